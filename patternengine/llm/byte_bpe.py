"""Byte-level BPE encoding and decoding with a segment tree over byte positions.

A piece (one match of the split pattern) starts as single bytes. The leaf at a byte position holds the rank of the
pair that starts there, joined with the position, so the root of a minimum tree is the leftmost pair of least rank.
A merge rewrites three leaves (the merged token, the absorbed one and the live neighbour to the left) and their paths
to the root. Pieces not seen before are merged many at a time, one merge per piece and step, with trees side by side
in one array; pieces beyond ``LONG`` bytes get a tree of their own, so a text without any split point costs
O(n log n). Merges depend on ranks alone, so encoding equals that of the public library for the same rank file.

Defined cases: a null text counts as empty and gives no ids; repeated rows are encoded row by row; ids are kept as
little-endian unsigned 32-bit integers in one binary column, and every other column passes through untouched.
"""

from __future__ import annotations

import base64
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from patternengine.llm.common import slices, table

#: Longest piece, in bytes, that is merged side by side with others.
LONG = 64
#: Pieces remembered by a worker; beyond it the memory starts anew.
REMEMBERED = 250_000
#: Bytes of text split at once.
PIECES_BYTES = 1 << 20
NONE = np.int64(1) << 60


class Ranks:
    """The rank file as lookup tables: token bytes, ids of single bytes, and merged id by pair of ids."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens = [b""] * (max(ranks.values()) + 1)
        for token, i in ranks.items():
            self.tokens[i] = token
        self.bytes = np.array([ranks[bytes([b])] for b in range(256)], dtype=np.int64)
        pairs = {}
        for token, i in ranks.items():
            for k in range(1, len(token)):
                left, right = ranks.get(token[:k]), ranks.get(token[k:])
                if left is not None and right is not None:
                    pairs[left << 32 | right] = i
        self.pairs = pairs
        size = 1 << (2 * len(pairs)).bit_length()
        self._mask, self._keys, self._merged = size - 1, np.full(size, -1, np.int64), np.full(size, NONE, np.int64)
        keys = np.fromiter(pairs.keys(), np.int64, len(pairs))
        values = np.fromiter(pairs.values(), np.int64, len(pairs))
        slot = self._slot(keys)
        while len(keys):
            free = self._keys[slot] == -1
            self._keys[slot[free]] = keys[free]
            placed = self._keys[slot] == keys
            self._merged[slot[placed]] = values[placed]
            keys, values, slot = keys[~placed], values[~placed], (slot[~placed] + 1) & self._mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        mixed = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (mixed >> np.uint64(40)).astype(np.int64) & self._mask

    def merged(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, ``NONE`` where the two do not merge."""
        keys = (left << 32 | right).ravel()
        slot = self._slot(keys)
        found = self._keys[slot]
        out = np.where(found == keys, self._merged[slot], NONE)
        open_ = np.flatnonzero((found != keys) & (found != -1))
        while len(open_):
            slot[open_] = (slot[open_] + 1) & self._mask
            found = self._keys[slot[open_]]
            hit = found == keys[open_]
            out[open_[hit]] = self._merged[slot[open_[hit]]]
            open_ = open_[~hit & (found != -1)]
        return out.reshape(left.shape)


@lru_cache(maxsize=2)
def load_ranks(path: str) -> Ranks:
    """Read a rank file. Executors find it where the installed package put it, so only its path travels."""
    with open(path, "rb") as f:
        return Ranks({base64.b64decode(a): int(b) for a, b in map(bytes.split, f)})


def merge_one(piece: bytes, ranks: Ranks) -> list[int]:
    """Merge a single piece with its own tree; for long pieces and as the plain form of ``merge_many``."""
    n = len(piece)
    size = 1 << max(0, n - 1).bit_length()
    ids = [int(ranks.bytes[b]) for b in piece]
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    pairs, none = ranks.pairs, (1 << 60, 0)
    leaf = lambda i: (r, i) if after[i] < n and (r := pairs.get(ids[i] << 32 | ids[after[i]])) is not None else none
    tree = [none] * size + [leaf(i) for i in range(n)] + [none] * (size - n)
    for k in range(size - 1, 0, -1):
        tree[k] = min(tree[2 * k], tree[2 * k + 1])

    def put(i: int, value: tuple[int, int]) -> None:
        k = size + i
        tree[k] = value
        while k > 1:
            k >>= 1
            least = min(tree[2 * k], tree[2 * k + 1])
            if tree[k] == least:
                break
            tree[k] = least

    while size > 1 and tree[1] is not none and tree[1][0] < none[0]:
        rank, at = tree[1]
        gone = after[at]
        ids[at], after[at] = rank, after[gone]
        if after[gone] < n:
            before[after[gone]] = at
        put(gone, none)
        put(at, leaf(at))
        if before[at] >= 0:
            put(before[at], leaf(before[at]))
    out, i = [], 0
    while i < n:
        out.append(ids[i])
        i = after[i]
    return out


def merge_many(pieces: list[bytes], ranks: Ranks) -> list[np.ndarray]:
    """Merge pieces of 2 to ``LONG`` bytes: one tree per piece, one merge per piece and step."""
    out: list[np.ndarray] = [None] * len(pieces)
    lengths = np.array([len(p) for p in pieces])
    sizes = 1 << np.ceil(np.log2(np.maximum(lengths, 2))).astype(int)
    for size in np.unique(sizes):
        mine = np.flatnonzero(sizes == size)
        for part in np.array_split(mine, max(1, len(mine) * int(size) // 500_000)):
            _merge_block([pieces[i] for i in part], lengths[part], int(size), ranks, part, out)
    return out


def _merge_block(pieces, lengths, size, ranks, where, out) -> None:
    n = len(pieces)
    flat = np.frombuffer(b"".join(p.ljust(size, b"\0") for p in pieces), np.uint8).reshape(n, size)
    live = np.arange(size)[None, :] < lengths[:, None]
    ids = np.zeros((n, size + 1), np.int64)
    ids[:, :size] = ranks.bytes[flat]
    after = np.tile(np.arange(1, size + 2), (n, 1))
    after = np.where(after < lengths[:, None], after, size)
    before = np.tile(np.arange(-1, size), (n, 1))
    shift = size.bit_length()
    tree = np.full((n, 2 * size), NONE, np.int64)
    first = ranks.merged(ids[:, : size - 1], ids[:, 1:size])
    usable = live[:, 1:] & (first < NONE)
    tree[:, size : 2 * size - 1] = np.where(usable, first << shift | np.arange(size - 1)[None, :], NONE)
    level = size
    while level > 1:
        np.minimum(tree[:, level : 2 * level : 2], tree[:, level + 1 : 2 * level : 2], out=tree[:, level // 2 : level])
        level //= 2
    alive = live.copy()
    rows = np.flatnonzero(tree[:, 1] < NONE)
    while len(rows):
        root = tree[rows, 1]
        at = root & ((1 << shift) - 1)
        gone = after[rows, at]
        nxt = after[rows, gone]
        ids[rows, at] = root >> shift
        after[rows, at] = nxt
        before[rows, nxt] = at
        alive[rows, gone] = False
        tree[rows, size + gone] = NONE
        right = np.where(nxt < size, ranks.merged(ids[rows, at], ids[rows, nxt]), NONE)
        tree[rows, size + at] = np.where(right < NONE, right << shift | at, NONE)
        left = before[rows, at]
        has = left >= 0
        back = np.where(has, left, 0)
        joined = np.where(has, ranks.merged(ids[rows, back], ids[rows, at]), NONE)
        tree[rows[has], size + left[has]] = np.where(joined < NONE, joined << shift | back, NONE)[has]
        for node in (size + gone, size + at, np.where(has, size + back, size + at)):
            node = node >> 1
            while node[0] >= 1:
                tree[rows, node] = np.minimum(tree[rows, 2 * node], tree[rows, 2 * node + 1])
                node = node >> 1
        rows = rows[tree[rows, 1] < NONE]
    ids = ids[:, :size].astype("<u4")
    for k in range(n):
        out[where[k]] = ids[k][alive[k]]


class Encoder:
    """Encodes texts; remembers the ids of a bounded number of pieces."""

    def __init__(self, ranks: Ranks, pattern: str):
        self.ranks, self.split, self.known = ranks, regex.compile(pattern).findall, {}

    def _learn(self, pieces: list[str]) -> None:
        if len(self.known) + len(pieces) > REMEMBERED:
            self.known.clear()
        short, names = [], []
        for piece in pieces:
            raw = piece.encode()
            if (whole := self.ranks.ranks.get(raw)) is not None:
                self.known[piece] = whole.to_bytes(4, "little")
            elif len(raw) <= LONG:
                short.append(raw)
                names.append(piece)
            else:
                self.known[piece] = np.array(merge_one(raw, self.ranks), "<u4").tobytes()
        if short:
            self.known.update(zip(names, (x.tobytes() for x in merge_many(short, self.ranks)), strict=True))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text, packed."""
        split = [self.split(t) for t in texts]
        new = set().union(*split).difference(self.known)
        if new:
            if len(self.known) + len(new) > REMEMBERED:  # all pieces of the slice are needed together
                self.known.clear()
                new = set().union(*split)
            self._learn(list(new))
        known = self.known.__getitem__
        return [b"".join(map(known, pieces)) for pieces in split]


@lru_cache(maxsize=2)
def encoder(path: str, pattern: str) -> Encoder:
    return Encoder(load_ranks(path), pattern)


def _with_columns(df: DataFrame, source: str, made: list[tuple[str, Callable[[list], list[bytes]]]], drop: tuple[str, ...]) -> DataFrame:
    """Add binary columns in one pass: the first from ``source``, each further one from the one before."""
    new = [name for name, _ in made]
    kept = [f for f in df.schema.fields if f.name not in (*drop, *new)]
    schema = T.StructType([*kept, *[T.StructField(n, T.BinaryType()) for n in new]])
    names = [f.name for f in kept]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, source, PIECES_BYTES):
            values, out = batch.column(batch.schema.get_field_index(source)).to_pylist(), []
            for _, make in made:
                values = make(values)
                out.append(pa.array(values, pa.binary()))
            columns = [batch.column(batch.schema.get_field_index(n)) for n in names]
            yield pa.RecordBatch.from_arrays([*columns, *out], [*names, *new])

    return df.mapInArrow(run, schema)


def _encode(path: str, pattern: str) -> Callable[[list], list[bytes]]:
    return lambda texts: encoder(path, pattern).encode([t or "" for t in texts])


def _decode(path: str) -> Callable[[list], list[bytes]]:
    def make(values: list) -> list[bytes]:
        token = load_ranks(path).tokens.__getitem__
        return [b"".join(map(token, np.frombuffer(v or b"", "<u4").tolist())) for v in values]

    return make


def encode(df: DataFrame, path: str, pattern: str, text: str = "text", out: str = "token_ids", drop: tuple[str, ...] = ()) -> DataFrame:
    """Add the packed ids of ``text``. A narrow pass: no shuffle, memory bounded by a slice and the remembered pieces."""
    return _with_columns(df, text, [(out, _encode(path, pattern))], drop)


def decode(df: DataFrame, path: str, ids: str = "token_ids", out: str = "decoded", drop: tuple[str, ...] = ()) -> DataFrame:
    """Add the bytes that packed ids stand for."""
    return _with_columns(df, ids, [(out, _decode(path))], drop)


def round_trip(df: DataFrame, path: str, pattern: str, text: str = "text", ids: str = "token_ids", out: str = "decoded", drop: tuple[str, ...] = ()) -> DataFrame:
    """Add the ids and what they decode to, with one worker for both."""
    return _with_columns(df, text, [(ids, _encode(path, pattern)), (out, _decode(path))], drop)


def default_path() -> str:
    from patternengine import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


def default_pattern() -> str:
    from patternengine import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def n_tokens(ids: str = "token_ids"):
    return (F.octet_length(ids) / 4).cast("long")


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    both = round_trip(docs, default_path(), default_pattern(), drop=("text",))
    return both.select("doc_id", n_tokens().alias("n_tokens"), F.sha2("token_ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with their packed ids, id count and whether decoding gave the text back.

    Columns that already have one of the three names are replaced.
    """
    kept = [c for c in docs.columns if c.lower() not in ("token_ids", "n_tokens", "round_trip")]
    coded = round_trip(docs.select(F.struct(*[docs[c] for c in kept]).alias("row")).select("row", "row.text"), default_path(), default_pattern())
    same = F.col("decoded") == F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    coded = coded.select("row", "token_ids", n_tokens().alias("n_tokens"), same.alias("round_trip"))
    return coded.select("row.*", "token_ids", "n_tokens", "round_trip")
