"""Removal of long byte strings that an earlier document has, through sampled suffixes in deep-shallow order.

A byte is removed where a ``LENGTH``-byte string covers it that also starts in a document of a smaller id. In every
such string the least hash of its ``GRAM``-byte grams (the rightmost on ties) is its anchor, which depends on the
string alone; neighbouring strings mostly share one, so an anchor owns a short run of string starts. The steps:

1. Whole texts that repeat are settled by their checksums: later copies go, the first one stays in the work.
2. Anchors (a hash, the document, the run) are packed by slice and dealt by hash bucket; those whose hash occurs in
   two documents or more go back to their documents. Where a pack alone shows that, two of its anchors stand in for
   all in the bucket, and the others take a way of their own, dealt evenly: a hash of very many documents fills no task.
3. The documents cut out the bytes of those runs and deal them by the same bucket; of equal runs within a pack only
   those of the least document go there, the others are settled.
4. A bucket first settles equal runs, then orders the suffixes of the rest deep-shallow; suffixes equal over
   ``LENGTH`` bytes form a class, and all but those of its least document are removed.
5. The documents merge the removed intervals.

Texts are shuffled once, by document, and that exchange serves steps 2, 3 and 5. No step pairs documents, and hashes
only choose what is compared: step 4 compares bytes (equal runs by 128-bit hash).

Defined cases: a null text is empty; texts shorter than ``LENGTH`` are never changed; a null id counts as larger than
any other; rows of one id are one document and never remove from each other; empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from patternengine.llm.common import slices, table, texts_of, width
from patternengine.llm.deep_shallow import order

LENGTH, GRAM = 50, 16
RUN = LENGTH - GRAM + 1
#: Bytes scanned at once (at most 2**21: a position takes 21 bits), and bytes whose anchors or runs are packed together.
PIECE, PACK = 1 << 19, 12 << 20
#: Text per bucket, about, and suffixes ordered at once.
BUCKET_BYTES, ORDERED = 4 << 20, 150_000
#: Rows of a batch, and anchors of a blob that no bucket has to see.
FREE, SALTS = 50_000, 32
NO_ID = np.iinfo(np.int64).max

_LOW = np.uint64((1 << 21) - 1)
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xFF51AFD7ED558CCD))


def anchors(data: bytes, ends: np.ndarray) -> tuple[np.ndarray, ...]:
    """Over texts laid end to end: per anchor its hash, first owned start, number of starts and offset of the gram."""
    n = len(data)
    empty = tuple(np.zeros(0, np.int64) for _ in range(4))
    if n < LENGTH:
        return empty
    eight = np.ndarray((n - 7,), "<u8", data, strides=(1,))
    h = eight[:-8] * _A
    h ^= h >> np.uint64(32)
    h += eight[8:] * _B
    h *= _C
    h ^= h >> np.uint64(29)
    key = (h & ~_LOW) | (_LOW - np.arange(len(h), dtype=np.uint64))
    m = key
    for step in (1, 2, 4, 8, 16):
        m = np.minimum(m[:-step], m[step:])
    m = np.minimum(m[: -(RUN - 32)], m[RUN - 32 :])  # the least of RUN grams from each start
    at = (_LOW - (m & _LOW)).astype(np.int64)
    ok = np.ones(len(at), bool)
    begins = np.concatenate([[0], ends[:-1]])
    for e in ends[:-1].tolist():  # starts too close to the end of a text
        ok[max(0, e - LENGTH + 1) : e] = False
    short = np.flatnonzero(ends - begins < LENGTH)
    for k in short.tolist():
        ok[begins[k] : ends[k]] = False
    s = np.flatnonzero(ok)
    if not len(s):
        return empty
    a = at[s]
    new = np.ones(len(s), bool)
    new[1:] = (a[1:] != a[:-1]) | (s[1:] != s[:-1] + 1)
    first = np.flatnonzero(new)
    count = np.diff(np.append(first, len(s)))
    return h[a[first]].astype(np.int64), s[first], count, a[first] - s[first]


def _pack(start: np.ndarray, count: np.ndarray, offset: np.ndarray, tag: np.ndarray) -> np.ndarray:
    return start << 28 | count << 22 | offset << 16 | tag


def _unpack(p: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    return p >> 28, (p >> 22) & 63, (p >> 16) & 63, p & 0xFFFF


def _tag(text: bytes) -> int:
    """Tells texts of one id apart."""
    return xxhash.xxh32_intdigest(text) & 0xFFFF


def _columns(*arrays: np.ndarray) -> bytes:
    """Arrays as one compressed blob; bytes of equal weight lie together."""
    parts = [np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1).T.tobytes() for a in arrays]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def _arrays(blob: bytes, *kinds: str) -> list[np.ndarray]:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    sizes = [np.dtype(k).itemsize for k in kinds]
    n, at, out = len(raw) // sum(sizes), 0, []
    for k, size in zip(kinds, sizes, strict=True):
        out.append(np.ascontiguousarray(raw[at : at + n * size].reshape(size, n).T).view(k).ravel())
        at += n * size
    return out


def _by_bucket(bucket: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    perm = np.argsort(bucket, kind="stable")
    cuts = np.flatnonzero(np.diff(bucket[perm])) + 1
    for part in np.split(perm, cuts):
        if len(part):
            yield int(bucket[part[0]]), part


def _ids(batch: pa.RecordBatch) -> np.ndarray:
    return batch.column(0).fill_null(int(NO_ID)).to_numpy(zero_copy_only=False)


def _find_anchors(buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, seen = [], 0

        def emit() -> Iterator[pa.RecordBatch]:
            h, doc, packed = (np.concatenate(x) for x in zip(*held, strict=True))
            held.clear()
            bucket = (h >> 32) % buckets  # a signed shift is fine: % gives a bucket from 0 up
            perm = np.lexsort((doc, h))
            first = np.flatnonzero(np.concatenate([[True], h[perm][1:] != h[perm][:-1]]))
            last = np.append(first[1:], len(h)) - 1
            several = doc[perm[first]] != doc[perm[last]]
            known = perm[np.repeat(several, last - first + 1)]
            ids, blobs = [], []
            for k in range(0, len(known), FREE):
                part = np.sort(known[k : k + FREE])
                ids.append(buckets + int((h[part[0]] ^ doc[part[0]]) % buckets))
                blobs.append(_columns(bucket[part].astype(np.int32), np.diff(doc[part], prepend=0), packed[part]))
            packed[known] = -1  # an anchor that stands in for its hash is not sent back from the bucket
            kept_here = np.ones(len(h), bool)
            kept_here[known] = False
            kept_here[perm[first[several]]] = kept_here[perm[last[several]]] = True
            at = np.flatnonzero(kept_here)
            for b, part in _by_bucket(bucket[at]):
                part = at[part]
                ids.append(b)
                blobs.append(_columns(h[part].astype(np.uint32), np.diff(doc[part], prepend=0), packed[part]))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(blobs, pa.binary())], ["bucket", "blob"])

        def scan(texts: list[bytes], ids: list[int], bases: list[int], tags: list[int]) -> None:
            ends = np.cumsum([len(t) for t in texts])
            h, s, n, off = anchors(b"".join(texts), ends)
            owner = np.searchsorted(ends, s, "right")
            local = s - np.concatenate([[0], ends])[owner] + np.array(bases)[owner]
            held.append((h, np.array(ids, np.int64)[owner], _pack(local, n, off, np.array(tags, np.int64)[owner])))

        for batch in slices(batches, "text", PIECE // 2):
            texts, ids, bases, tags, size = [], [], [], [], 0
            for i, t in zip(_ids(batch).tolist(), texts_of(batch, "text"), strict=True):
                if len(t) < LENGTH:
                    continue
                tag = _tag(t)
                for a in range(0, len(t) - LENGTH + 1, PIECE // 2):
                    piece = t[a : a + PIECE // 2 + LENGTH - 1]
                    if size and size + len(piece) > PIECE:
                        scan(texts, ids, bases, tags)
                        texts, ids, bases, tags, size = [], [], [], [], 0
                    texts.append(piece)
                    ids.append(i)
                    bases.append(a)
                    tags.append(tag)
                    size += len(piece)
                    seen += len(piece)
            if texts:
                scan(texts, ids, bases, tags)
            if seen >= PACK:
                yield from emit()
                seen = 0
        if held:
            yield from emit()

    return run


def _grouped(batches: Iterator[pa.RecordBatch], buckets: int) -> Iterator[tuple[int, list]]:
    """Rows of sorted (bucket, ...) batches, bucket by bucket; those beyond the buckets one at a time."""
    key, rows = None, []
    for batch in batches:
        for row in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            if rows and (row[0] != key or key >= buckets):
                yield key, rows
                rows = []
            key = row[0]
            rows.append(row[1:])
    if rows:
        yield key, rows


def _shared_anchors(buckets: int):
    """Anchors whose hash occurs in two documents or more."""

    def rows_of(doc: np.ndarray, packed: np.ndarray, bucket: np.ndarray) -> Iterator[pa.RecordBatch]:
        for a in range(0, len(doc), FREE):
            cut = slice(a, a + FREE)
            yield pa.RecordBatch.from_arrays([pa.array(doc[cut], pa.int64()), pa.array(packed[cut], pa.int64()), pa.array(bucket[cut], pa.int32())], ["doc_id", "packed", "bucket"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for bucket, rows in _grouped(batches, buckets):
            if bucket >= buckets:
                for (blob,) in rows:
                    own, doc, packed = _arrays(blob, "<i4", "<i8", "<i8")
                    yield from rows_of(np.cumsum(doc), packed, own)
                continue
            h, doc, packed = (np.concatenate(x) for x in zip(*[(a, np.cumsum(b), c) for a, b, c in (_arrays(r[0], "<u4", "<i8", "<i8") for r in rows)], strict=True))
            perm = np.argsort(h, kind="stable")
            hs, ds = h[perm], doc[perm]
            first = np.flatnonzero(np.concatenate([[True], hs[1:] != hs[:-1]]))
            several = np.minimum.reduceat(ds, first) != np.maximum.reduceat(ds, first)
            keep = perm[np.repeat(several, np.diff(np.append(first, len(hs))))]
            keep = keep[packed[keep] >= 0]
            yield from rows_of(doc[keep], packed[keep], np.full(len(keep), bucket, np.int32))

    return run


def _whole_run(packed: np.ndarray) -> np.ndarray:
    start, count, _, tag = _unpack(packed)
    return start << 28 | (count + LENGTH - 1) << 16 | tag


def _cut_runs(buckets: int):
    return lambda batches: _cut(batches, buckets)


def _cut(batches: Iterator[pa.RecordBatch], buckets: int) -> Iterator[pa.RecordBatch]:
    """The bytes of the wanted runs, packed by bucket."""
    held, size = [], 0

    def emit() -> Iterator[pa.RecordBatch]:
        doc, packed, bucket = (np.concatenate(x) for x in zip(*[h[:3] for h in held], strict=True))
        pieces = [p for h in held for p in h[3]]
        held.clear()
        ids, heads, bodies = [], [], []
        press = zstandard.ZstdCompressor(level=1)
        numbers: dict[bytes, int] = {}
        kind = np.fromiter((numbers.setdefault(p, len(numbers)) for p in pieces), np.int64, len(pieces))
        least = np.full(len(numbers), NO_ID)
        np.minimum.at(least, kind, doc)
        settled = doc > least[kind]
        done = np.flatnonzero(settled)
        for k in range(0, len(done), FREE):
            part = done[k : k + FREE]
            ids.append(buckets + int((doc[part[0]] + k) % buckets))
            heads.append(_columns(np.diff(doc[part], prepend=0), _whole_run(packed[part])))
            bodies.append(b"")
        at = np.flatnonzero(~settled)
        for b, part in _by_bucket(bucket[at]):
            part = at[part]
            ids.append(b)
            heads.append(_columns(np.diff(doc[part], prepend=0), packed[part]))
            bodies.append(press.compress(b"".join([pieces[i] for i in part.tolist()])))
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(heads, pa.binary()), pa.array(bodies, pa.binary())], ["bucket", "head", "body"])

    for batch in slices(batches, "text"):
        ids, texts, wanted = _ids(batch), texts_of(batch, "text"), batch.column(2)
        for k, t in enumerate(texts):
            w = wanted[k].values
            packed, bucket = (w.field(c).to_numpy(zero_copy_only=False) for c in (0, 1))
            start, count, _, tag = _unpack(packed)
            mine = tag == _tag(t)
            packed, bucket, start, count = packed[mine], bucket[mine], start[mine], count[mine]
            if len(packed):
                stop = start + count + LENGTH - 1
                held.append((np.full(len(packed), ids[k]), packed, bucket, [t[a:b] for a, b in zip(start.tolist(), stop.tolist(), strict=True)]))
                size += int((stop - start).sum())
        if size >= PACK:
            yield from emit()
            size = 0
    if held:
        yield from emit()


def repeated_runs(doc: np.ndarray, count: np.ndarray, offset: np.ndarray, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of runs of string starts: (run, first start, last start) for the strings that a smaller document has too."""
    ids = {}
    kind = np.fromiter((ids.setdefault(xxhash.xxh3_128_digest(p), len(ids)) for p in pieces), np.int64, len(pieces))
    perm = np.lexsort((doc, kind))
    lead = perm[np.concatenate([[True], np.diff(kind[perm]) != 0])]  # the least document of each kind of run
    least = doc[lead]
    later = np.flatnonzero(doc > least[kind])
    out = [(later, np.zeros(len(later), np.int64), count[later] - 1)]
    # kinds whose gram is in no other kind have nothing to be compared with
    grams = {}
    gram = np.fromiter((grams.setdefault(pieces[i][o : o + GRAM], len(grams)) for i, o in zip(lead.tolist(), offset[lead].tolist(), strict=True)), np.int64, len(lead))
    several = np.bincount(gram, minlength=len(grams))[gram] > 1
    todo, gram = lead[several], gram[several]
    by_gram = np.argsort(gram, kind="stable")
    todo, gram = todo[by_gram], gram[by_gram]
    # the least document may have a run of a kind at several places
    place = np.flatnonzero(doc == least[kind])
    place = place[np.argsort(kind[place], kind="stable")]
    have = np.bincount(kind[place], minlength=len(least))
    # strings that are equal have the same gram, so whole grams can be settled one lot at a time
    edge = np.flatnonzero(np.diff(gram, prepend=-1)) if len(todo) else np.zeros(0, np.int64)
    lot = (np.cumsum(count[todo]) - count[todo])[edge] // ORDERED
    for part in np.split(todo, edge[np.flatnonzero(np.diff(lot)) + 1]) if len(todo) else ():
        run, low, high = _seen_strings(doc, count, pieces, part)
        if len(run):
            kinds = kind[run]
            times = have[kinds]
            each = np.repeat(np.arange(len(kinds)), times)
            nth = np.arange(len(each)) - np.repeat(np.cumsum(times) - times, times)
            out.append((place[(np.cumsum(have) - have)[kinds[each]] + nth], low[each], high[each]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def _seen_strings(doc: np.ndarray, count: np.ndarray, pieces: list[bytes], todo: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order the strings of the runs ``todo``; (run, first, last) start of those that a smaller document has too."""
    n = count[todo]
    wide = LENGTH + RUN
    padded = np.frombuffer(b"".join(pieces[i].ljust(wide, b"\0") for i in todo.tolist()), np.uint8).reshape(-1, wide)
    run = np.repeat(np.arange(len(todo)), n)
    begin = np.arange(len(run)) - np.repeat(np.cumsum(n) - n, n)
    rows = np.lib.stride_tricks.sliding_window_view(padded, LENGTH, axis=1)[run, begin]
    sorted_, cls = order(rows)
    docs = doc[todo][run]
    low = np.minimum.reduceat(docs[sorted_], np.flatnonzero(np.concatenate([[True], np.diff(cls) != 0])))
    seen = np.zeros(len(run), bool)
    seen[sorted_] = docs[sorted_] > low[cls]
    at = np.flatnonzero(seen)
    if not len(at):
        return at, at, at
    first = np.flatnonzero(np.concatenate([[True], (np.diff(at) != 1) | (np.diff(run[at]) != 0)]))
    last = at[np.append(first[1:], len(at)) - 1]
    return todo[run[at[first]]], begin[at[first]], begin[last]


def _settle(buckets: int):
    """Removed intervals of each document, bucket by bucket."""

    def rows_of(doc: np.ndarray, span: np.ndarray) -> Iterator[pa.RecordBatch]:
        for a in range(0, len(doc), FREE):
            yield pa.RecordBatch.from_arrays([pa.array(doc[a : a + FREE], pa.int64()), pa.array(span[a : a + FREE], pa.int64())], ["doc_id", "span"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for bucket, rows in _grouped(batches, buckets):
            if bucket >= buckets:
                for head, _ in rows:
                    doc, span = _arrays(head, "<i8", "<i8")
                    yield from rows_of(np.cumsum(doc), span)
                continue
            docs, heads, pieces = [], [], []
            for head, body in rows:
                d, p = _arrays(head, "<i8", "<i8")
                docs.append(np.cumsum(d))
                heads.append(p)
                text, at = zstandard.ZstdDecompressor().decompress(body), 0
                for n in ((p >> 22) & 63).tolist():
                    pieces.append(text[at : at + n + LENGTH - 1])
                    at += n + LENGTH - 1
            doc, packed = np.concatenate(docs), np.concatenate(heads)
            start, count, offset, tag = _unpack(packed)
            r, low, high = repeated_runs(doc, count, offset, pieces)
            yield from rows_of(doc[r], (start[r] + low) << 28 | (high - low + LENGTH) << 16 | tag[r])

    return run


def _remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "text"):
        out = []
        spans_in, copy = batch.column(2), batch.column(3).to_pylist()
        for k, t in enumerate(texts_of(batch, "text")):
            spans: list[dict] = []
            if copy[k]:
                spans = [{"start": 0, "stop": len(t)}]
            elif spans_in[k].is_valid:
                p = spans_in[k].values.to_numpy(zero_copy_only=False)
                p = p[(p & 0xFFFF) == _tag(t)]
                a = p >> 28
                b = a + ((p >> 16) & 0xFFF)
                o = np.argsort(a)
                a, b = a[o], np.maximum.accumulate(b[o])
                if len(a):
                    f = np.flatnonzero(np.concatenate([[True], a[1:] > b[:-1]]))
                    spans = [{"start": x, "stop": y} for x, y in zip(a[f].tolist(), b[np.append(f[1:], len(a)) - 1].tolist(), strict=True)]
            kept, at = [], 0
            for s in spans:
                kept.append(t[at : s["start"]])
                at = s["stop"]
            out.append((len(t), spans, b"".join(kept) + t[at:]))
        kinds = (pa.int64(), pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])), pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(4), *[pa.array([o[i] for o in out], kind) for i, kind in enumerate(kinds)]], ["doc_id", "row", "n_bytes", "spans", "kept"])


def remove_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", row: Column | None = None) -> DataFrame:
    """(doc_id, row, n_bytes, spans, kept): per row of ``docs`` its removed spans and the bytes that stay.

    ``row`` is any further column to hand through, such as a struct of the other columns.
    """
    parts = width(docs)
    base = docs.select(docs[doc_id].cast("long").alias("doc_id"), docs[text].alias("text"), (F.lit(0) if row is None else row).alias("row"))
    size = base.agg(F.sum(F.octet_length("text").cast("long")).alias("n")).first()["n"] or 0
    buckets = max(parts, int(size // BUCKET_BYTES) + 1)
    mine = F.coalesce("doc_id", F.lit(int(NO_ID)).cast("long"))
    print_ = [F.xxhash64("text").alias("t1"), F.crc32(F.col("text").cast("binary")).alias("t2"), F.octet_length("text").alias("t3")]
    prints = base.where(F.octet_length("text") >= LENGTH).select(mine.alias("doc_id"), *print_)
    first = prints.groupBy("t1", "t2", "t3").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last")
    # a text of very many copies meets its first one in SALTS parts
    first = first.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    prints = prints.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
    copies = prints.join(first, ["t1", "t2", "t3", "salt"]).where("doc_id > first").select("doc_id", "t1", "t2").distinct()
    copies = copies.groupBy("doc_id").agg(F.collect_set(F.struct("t1", "t2")).alias("copies"))
    dealt = base.withColumn("key", mine).repartition(parts, "key")
    own = F.struct(F.xxhash64("text").alias("t1"), F.crc32(F.col("text").cast("binary")).alias("t2"))
    marked = dealt.join(copies.withColumnRenamed("doc_id", "key"), "key", "left")
    marked = marked.withColumn("copy", F.coalesce(F.array_contains("copies", own), F.lit(False))).select("key", "doc_id", "text", "row", "copy")
    # all readers take the same columns of the exchange and filter above it, so that it is written once
    fresh = marked.where(~F.col("copy")).select("key", "text", "doc_id", "row")
    found = fresh.mapInArrow(_find_anchors(buckets), "bucket int, blob binary")
    shared = found.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(_shared_anchors(buckets), "doc_id long, packed long, bucket int")
    wanted = shared.groupBy(F.col("doc_id").alias("key")).agg(F.collect_list(F.struct("packed", "bucket")).alias("wanted"))
    runs = fresh.join(wanted, "key").select("key", "text", "wanted", "doc_id", "row").mapInArrow(_cut_runs(buckets), "bucket int, head binary, body binary")
    spans = runs.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(_settle(buckets), "doc_id long, span long")
    spans = spans.groupBy(F.col("doc_id").alias("key")).agg(F.collect_list("span").alias("spans"))
    joined = marked.join(spans, "key", "left").select("doc_id", "text", "spans", "copy", "row", "key")
    kind = base.schema["row"].dataType.simpleString()
    return joined.mapInArrow(_remove, f"doc_id long, row {kind}, n_bytes long, spans array<struct<start:long,stop:long>>, kept binary")


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = remove_repeats(table(spark, sf_dir, "documents"))
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["stop"] - s["start"])
    return done.select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents without repeated strings; a character cut in two goes, and so does a document left without words."""
    cells = F.struct(*[docs[c].alias(f"c{i}") for i, c in enumerate(docs.columns)])
    text_at = docs.columns.index("text")
    done = remove_repeats(docs, row=cells.dropFields(f"c{text_at}").withField("null", docs["text"].isNull()))
    changed = F.size("spans") > 0
    raw = F.col("kept").cast("string")
    text = F.when(changed, F.regexp_replace(F.make_valid_utf8(raw), "\uFFFD", "")).when(~F.col("row.null"), raw)
    out = done.withColumn("_text", text).withColumn("_changed", changed)
    out = out.where(~F.col("_changed") | F.col("_text").rlike(r"[^\x20\x09-\x0D]"))

    def column(i: int, name: str) -> Column:
        if i == text_at:
            return F.col("_text").alias(name)
        if name == "n_chars":
            return F.when(F.col("_changed"), F.length("_text").cast("long")).otherwise(F.col(f"row.c{i}")).alias(name)
        return F.col(f"row.c{i}").alias(name)

    return out.select(*[column(i, c) for i, c in enumerate(docs.columns)])
