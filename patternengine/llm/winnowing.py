"""Benchmark decontamination by winnowing.

Words are hashed, ``GRAM``-word grams are hashed from them, and in every run of ``RUN`` consecutive grams the
rightmost least one is a fingerprint. Any shared span of ``GRAM + RUN - 1`` = 10 words holds a whole run, so both
sides choose the same gram in it and share a fingerprint. Documents and items are joined on fingerprints; a hit is
extended to every 10-word window around it, and the windows the item really has mark the document's words.
Items of fewer than 10 words are one window each, looked up by their own length.

The benchmark goes out in blocks of a bounded size; each block is one narrow pass over the documents that adds to the
columns of the pass before, so nothing is shuffled and no item is dropped however many there are.

Defined cases: a null or wordless text has no words and no hits; an item without words has no window; an item without
an id counts under the empty string; repeated documents are judged row by row; repeated items count once per id.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from patternengine.llm.common import slices, table, texts_of

SPAN, GRAM = 10, 5
RUN = SPAN - GRAM + 1
#: Bytes of item text in one block, and so in one task's index.
BLOCK_BYTES = 16 << 20

_WORD_BYTES = bytes(b if b >= 0x80 or chr(b).isalnum() else 0x20 for b in range(256))
_ODD = np.uint64(0x9E3779B97F4A7C15)


def words(text: bytes) -> list[bytes]:
    """Lower-cased words: runs of ASCII letters, digits and any other character beyond ASCII."""
    return text.lower().translate(_WORD_BYTES).split()


def hashed(tokens: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh64_intdigest, tokens), np.uint64, len(tokens))


def _powers(n: int) -> np.ndarray:
    return np.array([pow(int(_ODD), i, 1 << 64) for i in range(n)], np.uint64)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def spans(h: np.ndarray, n: int, starts: np.ndarray | None = None) -> np.ndarray:
    """Hash of the ``n`` words from each start (all starts by default)."""
    if starts is not None:
        return _mix((h[starts[:, None] + np.arange(n)] * _powers(n)).sum(axis=1, dtype=np.uint64))
    out = np.zeros(max(0, len(h) - n + 1), np.uint64)
    for k, p in enumerate(_powers(n)):
        out += h[k : len(h) - n + 1 + k] * p
    return _mix(out)


def fingerprints(h: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Positions of the chosen grams. ``last[i]`` is the word after the end of the text that word ``i`` is in."""
    if len(h) < SPAN:
        return np.zeros(0, np.int64)
    grams = spans(h, GRAM)
    at = np.arange(len(grams))
    runs = at[: len(h) - SPAN + 1]
    runs = runs[runs + SPAN <= last[runs]]
    best, where = grams[runs], runs.copy()
    for k in range(1, RUN):
        other = grams[runs + k]
        take = other <= best
        best[take], where[take] = other[take], runs[take] + k
    return np.unique(where)


@dataclass
class Index:
    """A block of items: their fingerprints, and the items that have each window, by window length."""

    marks: np.ndarray
    windows: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]  # sorted hashes, offsets into items, items
    names: list[str]


def build_index(items: list[tuple[str | None, str | None]]) -> Index:
    names = sorted({"" if i is None else str(i) for i, _ in items})
    number = {n: k for k, n in enumerate(names)}
    marks, found = [np.zeros(0, np.uint64)], {}
    for name, text in items:
        h = hashed(words((text or "").encode()))
        if not len(h):
            continue
        n = min(len(h), SPAN)
        found.setdefault(n, []).append(np.stack([w := np.unique(spans(h, n)), np.full(len(w), number["" if name is None else str(name)], np.uint64)]))
        if n == SPAN:
            marks.append(spans(h, GRAM, fingerprints(h, np.full(len(h), len(h)))))
    windows = {}
    for n, parts in found.items():
        hashes, owners = np.unique(np.concatenate(parts, axis=1), axis=1)
        keys, first = np.unique(hashes, return_index=True)
        windows[n] = keys, np.append(first, len(hashes)), owners.astype(np.int64)
    return Index(np.unique(np.concatenate(marks)), windows, names)


def _position(keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Place of each value in the sorted keys, -1 where it is absent."""
    if not len(keys):
        return np.full(len(values), -1)
    at = np.minimum(np.searchsorted(keys, values), len(keys) - 1)
    return np.where(keys[at] == values, at, -1)


def scan(texts: list[bytes], index: Index) -> tuple[np.ndarray, np.ndarray, list[set[str]], np.ndarray]:
    """Over texts laid end to end: words per text, mask of hit words, item names per text, first word of each text."""
    split = [words(t) for t in texts]
    counts = np.array([len(s) for s in split])
    h = hashed([w for s in split for w in s])
    ends = np.cumsum(counts)
    owner = np.repeat(np.arange(len(texts)), counts)
    last = ends[owner]
    edge = np.zeros(len(h) + 1, np.int64)
    names: list[set[str]] = [set() for _ in texts]
    for n, (keys, offsets, items) in index.windows.items():
        if n == SPAN:
            chosen = fingerprints(h, last)
            chosen = chosen[_position(index.marks, spans(h, GRAM, chosen)) >= 0]
            starts = np.unique((chosen[:, None] - np.arange(RUN)).ravel())
            starts = starts[starts >= 0]
            starts = starts[starts + n <= last[starts]]
            place = _position(keys, spans(h, n, starts))
        else:
            starts = np.arange(max(0, len(h) - n + 1))
            starts = starts[starts + n <= last[starts]]
            place = _position(keys, spans(h, n)[starts])
        starts, place = starts[place >= 0], place[place >= 0]
        np.add.at(edge, starts, 1)
        np.add.at(edge, starts + n, -1)
        for d, p in np.unique(np.stack([owner[starts], place]), axis=1).T.tolist():
            names[d].update(index.names[i] for i in items[offsets[p] : offsets[p + 1]])
    return counts, np.cumsum(edge[:-1]) > 0, names, ends - counts


RESULT = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("hit_mask", T.BinaryType()),
        T.StructField("n_hit", T.LongType()),
        T.StructField("items", T.ArrayType(T.StringType())),
    ]
)


def _blocks(items: DataFrame, block_bytes: int) -> Iterator[list[tuple]]:
    """The items in blocks of about ``block_bytes``; an item of a longer text is a block of its own, more or less."""
    size = F.sum(F.octet_length(F.coalesce("text", F.lit(""))).cast("long") + 16)
    total = items.agg(size.alias("n")).first()["n"] or 0
    n = int(total // block_bytes) + 1
    for k in range(n):
        part = items if n == 1 else items.where(F.pmod(F.xxhash64("name", "text"), F.lit(n)) == k)
        rows = [(r["name"], r["text"]) for r in part.distinct().collect()]
        if rows or n == 1:
            yield rows


def decontaminate(docs: DataFrame, items: DataFrame, text: str = "text", item_id: str = "item_id", item_text: str = "text", block_bytes: int = BLOCK_BYTES, drop: tuple[str, ...] = ()) -> DataFrame:
    """``docs`` with ``n_words``, ``hit_mask`` (bits by word), ``n_hit`` and ``items`` (sorted names)."""
    items = items.select(items[item_id].cast("string").alias("name"), items[item_text].alias("text"))
    out = docs.drop(*[f.name for f in RESULT if f.name != text])
    for k, rows in enumerate(_blocks(items, block_bytes)):
        out = _pass(out, build_index(rows), text, first=k == 0)
    return out.drop(*drop)


def _pass(docs: DataFrame, index: Index, text: str, first: bool) -> DataFrame:
    kept = [f for f in docs.schema.fields if f.name not in RESULT.names]
    names = [f.name for f in kept]
    shared = docs.sparkSession.sparkContext.broadcast(index)  # one block: its size is bounded by the caller

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text):
            counts, hit, found, begin = scan(texts_of(batch, text), shared.value)
            before = None if first else [batch.column(batch.schema.get_field_index(n)).to_pylist() for n in ("hit_mask", "items")]
            masks, hits, lists = [], [], []
            for d, n in enumerate(counts.tolist()):
                mine = hit[begin[d] : begin[d] + n]
                if before:
                    mine = mine | np.unpackbits(np.frombuffer(before[0][d], np.uint8), count=n).astype(bool)
                    found[d].update(before[1][d])
                masks.append(np.packbits(mine).tobytes())
                hits.append(int(mine.sum()))
                lists.append(sorted(found[d]))
            columns = [batch.column(batch.schema.get_field_index(n)) for n in names]
            new = [pa.array(counts, pa.int64()), pa.array(masks, pa.binary()), pa.array(hits, pa.int64()), pa.array(lists, pa.list_(pa.string()))]
            yield pa.RecordBatch.from_arrays([*columns, *new], [*names, *RESULT.names])

    return docs.mapInArrow(run, T.StructType([*kept, *RESULT.fields]))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    marked = decontaminate(docs, table(spark, sf_dir, "benchmark"), drop=("text", "hit_mask"))
    return marked.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents without any benchmark window, unchanged."""
    renamed = docs.select(*[docs[c].alias(f"d_{c}") for c in docs.columns])
    clean = decontaminate(renamed, table(spark, sf_dir, "benchmark"), text="d_text").where("n_hit = 0")
    return clean.select(*[F.col(f"d_{c}").alias(c) for c in docs.columns])
