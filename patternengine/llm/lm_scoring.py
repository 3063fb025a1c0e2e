"""Language-model scores of whole documents, beside a word-unigram base.

One pass over the texts turns each block of documents into numbered words (its state) and sends on, from every
training document, the counts of its words and of their prefixes in subword ids, by hash, and counts of tokens after
buckets of the token before. Words and prefixes meet in their bucket and their totals go back to the blocks that have
them. The attention layer is trained in numpy on all windows of all training documents, each window once: ``ROUNDS``
rounds share the blocks, and in each the weights that the partitions reach are averaged. Scoring reads the states, not
the texts: base and prefix counts from the totals, the rest from the layer.

What reaches the driver is bounded by the vocabulary of the tokenizer and the model, not by the corpus. Blocks of
about ``BLOCK_BYTES`` of text are dealt by a hash of the row, so a source or an id of very many rows spreads, and a
task holds one block, or one bucket of about eight blocks' words, at a time.

Defined cases: a null text is empty and has one token, its end; a null id counts as training; repeated rows are scored
alike; without training documents every count is zero and the model is the untrained one.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternengine.llm import attention_lm as lm
from patternengine.llm.byte_bpe import default_path, default_pattern, load_ranks
from patternengine.llm.common import cut, table, width

BLOCK_BYTES = 12 << 20
ROUNDS = 3
#: Tokens scored or counted at once.
SCORED = 1_000_000
#: Partial averages of a round that reach the driver.
GROUPS = 64
#: Stands for the count of the mark before a text.
ALWAYS = 1e12
WORDS, PREFIXES, PAIRS, TOTALS, STATE = range(5)
ROWS = "kind int, block int, part int, n long, v long, blob binary"

_ODD_SPACE = re.compile(r"\s")


class Codes(dict):
    """Numbers words by first appearance."""

    def __missing__(self, word: bytes) -> int:
        code = self[word] = len(self)
        return code


@lru_cache(maxsize=1)
def _tokenizer(path: str, pattern: str):
    import tiktoken

    ranks = load_ranks(path).ranks
    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), ranks[b"\n"], max(ranks.values()) + 1


def word_ids(words: list[bytes], path: str, pattern: str) -> tuple[np.ndarray, np.ndarray]:
    """Subword ids of each word after a space, end to end, and their numbers.

    Words go through the tokenizer in one text, a line each; the split pattern never joins a word to a line end.
    """
    coder, line, _ = _tokenizer(path, pattern)
    texts = [w.decode() for w in words]
    odd = [i for i, t in enumerate(texts) if _ODD_SPACE.search(t)]
    for i in odd:  # white space beyond ASCII inside a word
        texts[i] = "x"
    ids = np.array(coder.encode_ordinary("".join([f" {t}\n" for t in texts])), np.int32)
    ends = np.flatnonzero(ids == line)
    assert len(ends) == len(words)
    lengths = np.diff(ends, prepend=-1) - 1
    ids = ids[ids != line]
    if odd:
        parts = np.split(ids, np.cumsum(lengths)[:-1])
        for i in odd:
            parts[i] = np.array(coder.encode_ordinary(" " + words[i].decode()), np.int32)
        lengths, ids = np.array([len(p) for p in parts]), np.concatenate(parts)
    return ids, lengths


class Block:
    """The texts of a block as word codes, and what follows from the distinct words."""

    def __init__(self):
        self.codes, self.docs = Codes(), []

    def add(self, text: bytes) -> None:
        words = text.lower().split()
        self.docs.append(np.fromiter(map(self.codes.__getitem__, words), np.int32, len(words)))

    def arranged(self, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Order of the codes by (bucket, hash), and bucket and hashes in that order."""
        digest = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, self.codes)), "<u8").reshape(-1, 2)
        high, low = digest[:, 0], digest[:, 1].astype(np.uint32)
        bucket = (high % np.uint64(buckets)).astype(np.int64)
        order = np.lexsort((low, high, bucket))
        return order, bucket[order], high[order], low[order]


def prefix_nodes(ids: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each distinct prefix of the words, and for every id the number of the prefix that ends with it."""
    begin = np.cumsum(lengths) - lengths
    state = np.zeros(len(lengths), np.uint64)
    out = np.empty(len(ids), np.uint64)
    words, k = np.flatnonzero(lengths > 0), 0
    while len(words):
        at = begin[words] + k
        x = (state[words] ^ (ids[at].astype(np.uint64) + np.uint64(1))) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        state[words] = out[at] = x ^ (x >> np.uint64(29))
        k += 1
        words = words[lengths[words] > k]
    return np.unique(out, return_inverse=True)


class Streams:
    """Texts of numbered words as sequences of tokens, each between two end tokens."""

    def __init__(self, end: int, ids: np.ndarray, lengths: np.ndarray):
        self.size, lengths = end + 1, lengths.astype(np.int64)
        self.mark = len(lengths)  # the end token as one more word
        self.begin = np.append(np.cumsum(lengths) - lengths, len(ids))
        inside = np.ones(len(ids) + 1, np.int64)
        inside[self.begin[np.append(lengths, 1) > 0]] = 0
        self.tokens = np.append(ids, end).astype(np.int64) + inside * self.size
        self.lengths = np.append(lengths, 1)

    def flat(self, docs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Places of the tokens in ``tokens``, tokens of each text, words with marks, and first place of each word."""
        mark = np.array([self.mark], np.int32)
        words = np.concatenate(list(chain.from_iterable((mark, d, mark) for d in docs)))
        n = self.lengths[words]
        total = np.cumsum(n)
        places = np.repeat(self.begin[words] - (total - n), n) + np.arange(total[-1])
        edges = np.cumsum([len(d) + 2 for d in docs])
        return places, np.diff(total[edges - 1], prepend=0), words, total - n

    def batches(self, docs: list[np.ndarray]) -> Iterator[list[np.ndarray]]:
        """The texts in lists of about ``SCORED`` tokens, or one text."""
        some, held = [], 0
        for d in docs:
            n = int(self.lengths[d].sum()) + 2
            if some and held + n > SCORED:
                yield some
                some, held = [], 0
            some.append(d)
            held += n
        if some:
            yield some


def _zip(*arrays: np.ndarray) -> bytes:
    parts = [np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1).T.tobytes() for a in arrays]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def _unzip(blob: bytes, *kinds: str) -> list[np.ndarray]:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8)
    sizes = [np.dtype(k).itemsize for k in kinds]
    n, at, out = len(raw) // sum(sizes), 0, []
    for k, size in zip(kinds, sizes, strict=True):
        out.append(np.ascontiguousarray(raw[at : at + n * size].reshape(size, n).T).view(k).ravel())
        at += n * size
    return out


def _pack(*arrays: np.ndarray) -> bytes:
    """Arrays of any lengths in one blob."""
    parts = [_zip(a) if len(a) else b"" for a in arrays]
    return np.array([len(p) for p in parts], "<u4").tobytes() + b"".join(parts)


def _unpack(blob: bytes, *kinds: str) -> list[np.ndarray]:
    at, out = 4 * len(kinds), []
    for k, n in zip(kinds, np.frombuffer(blob, "<u4", len(kinds)).tolist(), strict=True):
        out.append(_unzip(blob[at : at + n], k)[0] if n else np.zeros(0, k))
        at += n
    return out


#: Per block: ids of documents, null ids, held out, words of each document, the words, subword ids, their number by word, order of the words, windows.
STATE_KINDS = ("<i8", "u1", "u1", "<u4", "<u4", "<u4", "<u4", "<u4")


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=["kind", "block", "part", "n", "v", "blob"])


def _grouped(batches: Iterator[pa.RecordBatch], key: int) -> Iterator[tuple[int, Iterator[tuple]]]:
    """Consecutive rows of equal key, as they stream in."""
    from itertools import groupby

    rows = (row for batch in batches for row in zip(*[c.to_pylist() for c in batch.columns], strict=True))
    return groupby(rows, key=lambda r: r[key])


def _by_bucket(bucket: np.ndarray, buckets: int) -> np.ndarray:
    return np.argsort(bucket.astype(np.uint16 if buckets <= 1 << 16 else np.uint64), kind="stable")  # short keys sort by radix


def _buckets(high: np.ndarray, low: np.ndarray, counts: np.ndarray, bucket: np.ndarray) -> Iterator[tuple[int, bytes]]:
    edges = np.concatenate([[0], np.flatnonzero(np.diff(bucket)) + 1, [len(bucket)]])
    for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
        if b > a:
            yield int(bucket[a]), _zip(high[a:b], low[a:b], counts[a:b].astype(np.uint32))


def _pairs(streams: Streams, docs: list[np.ndarray]) -> bytes:
    """Counts of (token, bucket of what is before it): of the word before for a starting token, of the id before for others."""
    size, keys, many = streams.size, [], []
    for some in streams.batches(docs):
        places, _, words, starts = streams.flat(some)
        tokens = streams.tokens[places]
        before = np.empty(len(tokens), np.int64)
        before[1:] = tokens[:-1] % size
        firsts = tokens[starts]
        before[starts[1:]] = firsts[:-1]
        scored = np.ones(len(tokens), bool)
        scored[0] = False
        marks = words == streams.mark
        scored[starts[1:][marks[1:] & marks[:-1]]] = False  # the mark before a text; an empty text is added below
        place = np.zeros(2 * size, np.int64)
        place[tokens] = 1
        used = np.flatnonzero(place)
        place[used] = np.arange(len(used))
        where = place[tokens]
        dense = np.bincount((where * lm.BUCKETS + lm.bucket_of(before))[scored], minlength=len(used) * lm.BUCKETS)
        at = np.flatnonzero(dense)
        keys.append(used[at // lm.BUCKETS] * lm.BUCKETS + at % lm.BUCKETS)
        many.append(dense[at])
        empty = sum(len(d) == 0 for d in some)
        if empty:
            keys.append(np.array([(size - 1) * lm.BUCKETS + int(lm.bucket_of(np.array([size - 1]))[0])]))
            many.append(np.array([empty]))
    keys, where = np.unique(np.concatenate(keys), return_inverse=True)
    return _zip(keys, np.bincount(where, np.concatenate(many)).astype(np.int64))


def _gather(path: str, pattern: str, buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end = _tokenizer(path, pattern)[2]
        for number, rows in _grouped(batches, 0):
            block, names, held = Block(), [], []
            for _, doc_id, held_out, text in rows:
                block.add((text or "").encode())
                names.append(doc_id)
                held.append(held_out)
            out, n_words = [], len(block.codes)
            learned = [d for d, no in zip(block.docs, held, strict=True) if not no]
            counts = np.bincount(np.concatenate([np.zeros(0, np.int32), *learned]), minlength=n_words)
            ids, lengths = word_ids(list(block.codes), path, pattern) if n_words else (np.zeros(0, np.int32), np.zeros(0, np.int64))
            order = np.zeros(0, np.int64)
            if n_words:
                order, bucket, high, low = block.arranged(buckets)
                out += [(WORDS, number, b, 0, 0, blob) for b, blob in _buckets(high, low, counts[order], bucket)]
                nodes, node = prefix_nodes(ids, lengths)
                times = np.bincount(node, np.repeat(counts, lengths), len(nodes))
                bucket = nodes % np.uint64(buckets)
                by = _by_bucket(bucket, buckets)
                low = np.zeros(len(nodes), np.uint32)
                out += [(PREFIXES, number, buckets + b, 0, 0, blob) for b, blob in _buckets(nodes[by], low, times[by], bucket[by])]
            streams = Streams(end, ids, lengths)
            if learned:
                out.append((PAIRS, number, 0, 0, 0, _pairs(streams, learned)))
            windows = sum(-(-(int(streams.lengths[d].sum()) + 1) // lm.WINDOW) for d in learned)
            state = _pack(
                np.array([x or 0 for x in names], "<i8"), np.array([x is None for x in names], "u1"), np.array(held, "u1"), np.array([len(d) for d in block.docs], "<u4"),
                np.concatenate([np.zeros(0, "<u4"), *block.docs]).astype("<u4"), ids.astype("<u4"), lengths.astype("<u4"), order.astype("<u4"),
            )
            yield _rows([*out, (STATE, number, 0, windows, 0, state)])

    return run


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums by bucket of words or prefixes, sent back to each block in its own order."""
    for part, rows in _grouped(batches, 2):
        rows = list(rows)  # about eight blocks' share of words, however many blocks there are
        a = [_unzip(r[5], "<u8", "<u4", "<u4") for r in rows]
        high, low, counts = (np.concatenate(x) for x in zip(*a, strict=True))
        order = np.lexsort((low, high))
        new = np.concatenate([[True], (np.diff(high[order]) != 0) | (np.diff(low[order]) != 0)])
        total = np.add.reduceat(counts[order].astype(np.int64), np.flatnonzero(new))
        back = np.empty(len(order), np.int64)
        back[order] = total[np.cumsum(new) - 1]
        ends = np.cumsum([len(x[0]) for x in a])
        out = [(r[0], r[1], part, 0, 0, _zip(x)) for r, x in zip(rows, np.split(back, ends[:-1]), strict=True)]
        if rows[0][0] == WORDS:
            out.append((TOTALS, 0, part, int(total.sum()), int((total > 0).sum()), b""))
        yield _rows(out)


def _add_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The pair counts of a partition's blocks as one sum; their number is bounded by the vocabulary."""
    keys, many = np.zeros(0, np.int64), np.zeros(0, np.int64)
    for batch in batches:
        for blob in batch.column(0).to_pylist():
            k, n = _unzip(blob, "<i8", "<i8")
            keys, where = np.unique(np.concatenate([keys, k]), return_inverse=True)
            many = np.bincount(where, np.concatenate([many, n]), len(keys)).astype(np.int64)
    for a in range(0, len(keys), 100_000):
        yield pa.RecordBatch.from_arrays([pa.array(keys[a : a + 100_000]), pa.array(many[a : a + 100_000])], ["key", "n"])


def _parts(batches: Iterator[pa.RecordBatch], end: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Tokens and lengths of the training documents of each state."""
    for batch in batches:
        for blob in batch.column(0).to_pylist():
            _, _, held, n, words, ids, lengths, _ = _unpack(blob, *STATE_KINDS)
            streams = Streams(end, ids, lengths)
            docs = [d for d, no in zip(np.split(words.astype(np.int64), np.cumsum(n)[:-1]), held.tolist(), strict=True) if not no]
            for some in streams.batches(docs):
                places, many, _, _ = streams.flat(some)
                yield streams.tokens[places], many


def _local(model: dict, lex, turn: int, windows: float):
    """One pass over the windows of a partition's blocks; ``windows`` is how many a partition has, about."""
    names = sorted(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done = 0

        def counted():
            nonlocal done
            for tokens, lengths in _parts(batches, lex.value.size - 1):
                done += int((-(-(lengths - 1) // lm.WINDOW)).sum())
                yield tokens, lengths

        trained = lm.train_windows(model, lex.value, counted(), windows, rate=0.02 / (1 + turn), seed=turn)
        if done:
            flat = np.concatenate([trained[k].ravel() for k in names])
            yield pa.RecordBatch.from_arrays([pa.array([done], pa.int64()), pa.array([flat.tobytes()], pa.binary())], ["n", "blob"])

    return run


def _average(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total, weight = None, 0
    for batch in batches:
        for n, blob in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            x = np.frombuffer(blob, np.float32).astype(np.float64) * n
            total, weight = x if total is None else total + x, weight + n
    if weight:
        yield pa.RecordBatch.from_arrays([pa.array([weight], pa.int64()), pa.array([(total / weight).astype(np.float32).tobytes()], pa.binary())], ["n", "blob"])


def train(gathered: DataFrame, size: int, parts: int) -> tuple[dict, lm.Lexicon]:
    """Lexicon from the pair counts, and the attention layer from all windows."""
    sc = gathered.sparkSession.sparkContext
    pairs = gathered.where(F.col("kind") == PAIRS).select("blob").mapInArrow(_add_pairs, "key long, n long")
    sums = pairs.groupBy("key").agg(F.sum("n").alias("n")).toArrow()  # lm.BUCKETS rows for each id and role at most
    lex = lm.lexicon(np.asarray(sums["key"], np.int64), np.asarray(sums["n"], np.int64), size)
    model = lm.start()
    shared = sc.broadcast(lex)  # bounded by the ids of the tokenizer
    names = sorted(model)
    states = gathered.where((F.col("kind") == STATE) & (F.col("n") > 0))
    rounds = states.groupBy(F.pmod("block", F.lit(ROUNDS)).alias("turn")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("blocks")).collect()
    for r in sorted(rounds):
        mine = states.where(F.pmod("block", F.lit(ROUNDS)) == r["turn"]).select("blob")
        local = mine.mapInArrow(_local(model, shared, r["turn"], r["n"] / min(parts, r["blocks"])), "n long, blob binary")
        groups = min(GROUPS, parts)
        few = local.withColumn("g", F.pmod(F.xxhash64("blob"), F.lit(groups))).repartition(groups, "g").select("n", "blob").mapInArrow(_average, "n long, blob binary").collect()
        weight = sum(x["n"] for x in few)
        flat = sum(np.frombuffer(x["blob"], np.float32).astype(np.float64) * (x["n"] / weight) for x in few).astype(np.float32)
        at = np.cumsum([0, *[model[n].size for n in names]])
        model = {n: flat[a:b].reshape(model[n].shape) for n, a, b in zip(names, at[:-1], at[1:], strict=True)}
    return lm.tamed(model), lex


RESULT = "doc_id long, held_out boolean, n_tokens long, n_known long, log_counts double, score double"


def _score(learned: int, buckets: int, shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, lex = shared.value
        for _, rows in _grouped(batches, 0):
            replies, state = {WORDS: {}, PREFIXES: {}}, None
            for _, kind, part, blob in rows:
                if kind == STATE:
                    state = _unpack(blob, *STATE_KINDS)
                else:
                    replies[kind][part] = _unzip(blob, "<i8")[0]
            names, missing, held, n, words, ids, lengths, order = state
            lengths = lengths.astype(np.int64)
            docs = np.split(words.astype(np.int64), np.cumsum(n)[:-1])
            counts = np.zeros(len(lengths), np.int64)
            streams = Streams(lex.size - 1, ids, lengths)
            follows = np.full(len(ids) + 1, ALWAYS)
            seen = np.full(len(ids) + 1, ALWAYS)
            whole, ends = np.full(len(lengths) + 1, ALWAYS), np.full(len(lengths) + 1, ALWAYS)
            if len(counts):
                counts[order] = np.concatenate([replies[WORDS][b] for b in sorted(replies[WORDS])])
                nodes, node = prefix_nodes(ids, lengths)
                times = np.empty(len(nodes), np.int64)
                times[_by_bucket(nodes % np.uint64(buckets), buckets)] = np.concatenate([replies[PREFIXES][b] for b in sorted(replies[PREFIXES])])
                follows[:-1] = times[node]
                seen[1:] = follows[:-1]
                whole[:-1] = times[node[np.cumsum(lengths) - 1]]
                ends[:-1] = counts
            logs, known = np.log10(counts + 1.0), counts > 0
            base = [float(logs[d].sum()) + math.log10(learned + 1.0) for d in docs]
            hits = [int(known[d].sum()) + (learned > 0) for d in docs]
            scores = []
            for some in streams.batches(docs):
                places, many, sequence, starts = streams.flat(some)
                f, s = follows[places], seen[places]
                f[starts[1:]], s[starts[1:]] = ends[sequence[:-1]], whole[sequence[:-1]]  # what a word is followed by
                scores.append(lm.score(model, lex, streams.tokens[places], many, f, s))
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(names, pa.int64(), mask=missing.astype(bool)), pa.array(held.astype(bool)), pa.array(n.astype(np.int64) + 1),
                    pa.array(hits, pa.int64()), pa.array(base, pa.float64()), pa.array(np.concatenate([np.zeros(0), *scores]), pa.float64()),
                ],
                names=["doc_id", "held_out", "n_tokens", "n_known", "log_counts", "score"],
            )

    return run


def score_documents(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", path: str | None = None, pattern: str | None = None) -> DataFrame:
    """Per document: held_out, n_tokens, n_known, train_tokens, base_score and score (log10 probabilities)."""
    path, pattern = path or default_path(), pattern or default_pattern()
    parts = width(docs)
    held = F.coalesce(F.pmod(F.crc32(docs[doc_id].cast("string").cast("binary")), F.lit(7)) == 2, F.lit(False))
    base = docs.select(docs[doc_id].cast("long").alias("doc_id"), held.alias("held_out"), F.coalesce(docs[text], F.lit("")).alias("text"))
    whole = base.agg(F.sum(F.octet_length("text").cast("long")).alias("n"), F.sum((~F.col("held_out")).cast("long")).alias("d")).first()
    learned = whole["d"] or 0
    blocks = max(1, min(parts, (whole["n"] or 0) // 500_000), int((whole["n"] or 0) // BLOCK_BYTES) + 1)
    buckets = max(1, min(parts, blocks), blocks // 8)
    dealt = base.withColumn("block", F.pmod(F.xxhash64("doc_id", "text", F.spark_partition_id()), F.lit(blocks)).cast("int"))  # equal rows spread, too
    ordered = dealt.select("block", "doc_id", "held_out", "text").repartition(parts, "block").sortWithinPartitions("block", "doc_id")
    gathered = cut(ordered.mapInArrow(_gather(path, pattern, buckets), ROWS))
    keyed = gathered.where(F.col("kind").isin(WORDS, PREFIXES))
    merged = cut(keyed.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(_merge, ROWS))
    size = max(load_ranks(path).ranks.values()) + 2
    totals = merged.where(F.col("kind") == TOTALS).agg(F.sum("n").alias("n"), F.sum("v").alias("v")).first()
    n_train, n_words = (totals["n"] or 0) + learned, (totals["v"] or 0) + (learned > 0)
    shared = docs.sparkSession.sparkContext.broadcast(train(gathered, size, parts))
    states = gathered.where(F.col("kind") == STATE).unionByName(merged.where(F.col("kind") != TOTALS)).select("block", "kind", "part", "blob")
    both = states.repartition(parts, "block").sortWithinPartitions("block")
    scored = both.mapInArrow(_score(learned, buckets, shared), RESULT)
    unit = math.log10(n_train + n_words + 1.0)
    return scored.select(
        "doc_id", "held_out", "n_tokens", "n_known", F.lit(n_train).cast("long").alias("train_tokens"),
        (F.col("log_counts") - F.col("n_tokens") * F.lit(unit)).alias("base_score"), "score",
    )


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"))
