"""SimHash near-duplicates found through pivot distance tables.

Every distinct fingerprint gets a table row: its Hamming distances to many reference fingerprints. Two fingerprints
within ``radius`` differ by at most ``radius`` in every coordinate. References live inside one of ``radius + 2`` bit
blocks each; a pair within ``radius`` leaves two blocks untouched, and there all coordinates, less the distance to the
all-zero reference, are equal. So candidates meet by equality of the coordinates of two blocks, are discarded by the
largest difference over the wide references, and survivors are verified on the fingerprints themselves.

A bucket of more than ``CROWD`` fingerprints is not paired off. Its members instead meet at points near them: for an
even radius two fingerprints are linked exactly where their balls of half the radius share a point (for an odd one,
where one ball is a step larger), so stars on shared points give the same components with a fixed number of rows per
member. Nothing is capped: buckets up to ``CROWD`` are paired, all others take the exact way of the points.

A 64-bit fingerprint is too coarse for a similarity of 0.8: copies that alike differ by five to fifteen bits, and so do
some strangers. In ``similar_groups`` it gives first candidates only. The others share a hash among the first fifth of
their shingle sets in one common order, which any two sets of that Jaccard similarity do. Members of such a key meet
representatives first, one a node and round: after the first round those of their key with an equal byte of fingerprint,
of which the nearest is taken. Where several components still share a key, the pairs across components whose sizes and
fingerprints allow it are compared at the end, in cells whose rows are linked at once and send on their links only.
Candidates are discarded by size and by the distance of ``LANES`` x 64 bits of fingerprint over the shingle set: at
a similarity of 0.8 about 78 of 512 bits differ (97 for small sets, deviation 9); ``LOOSE`` allows six deviations more.
Every survivor is verified by the Jaccard similarity of the sets. No key is capped; frequent shingles come last in the
order, so few texts share them.

Defined cases: a null or wordless text has fingerprint zero and is linked like any other; a text of fewer words than
a shingle is one shingle; repeated rows share their fingerprint and component; a null id never becomes a component id
unless the component has no other. The stage tells rows apart by id and text, so rows without an id, or of one id and
several texts, stay unless they are like another row.
"""

from __future__ import annotations

import math
import random
from collections.abc import Iterator
from itertools import chain, combinations, groupby, repeat

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from patternengine.llm.common import cut, release, slices, table, texts_of, width
from patternengine.llm.components import components

BITS, SEED = 64, 42
LANES = 8
#: Fingerprints in a bucket that are still paired off.
CROWD = 48
#: References inside each block, and over all bits.
IN_BLOCK, WIDE = 10, 8
#: Bits by which sets of so many shingles may differ before a candidate is discarded; smaller sets are all verified.
LOOSE = ((64, 130), (32, 138), (12, 152))
#: Documents looked at for frequent shingles, in how many of them a shingle is frequent, and most of them noted.
LOOKED_AT, OFTEN, MOST_OFTEN = 10_000, 5, 500_000
#: Rounds of stars, pairs for each row of a key that are compared at once, members of a key in one part at least.
TURNS, EASY, PART = 2, 8, 500
#: Share of the pairs that a round has to settle for another one to follow, and least keys of a node that are noted.
SETTLES, NOTED = 0.1, 8
#: Texts of one side in a cell, at most about, and number of cells a text goes to, where pairs are many, before sides grow.
CELL, CELLS = 5000, 8
#: Pairs looked at in one step.
STEP = 100_000
#: Keys in a bucket, about; rows that are broadcast, or edges that are settled on the driver.
BUCKET_KEYS, FEW = 2_000_000, 200_000


def shingle_hashes(text: bytes, n: int) -> np.ndarray:
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= n:
        shingles = [b" ".join(words)]
    else:
        shingles = list(map(b" ".join, zip(*[words[k:] for k in range(n)], strict=False)))
    return np.fromiter(map(xxhash.xxh64_intdigest, shingles, repeat(SEED)), np.uint64, len(shingles))


def _ones(h: np.ndarray) -> np.ndarray:
    """How many of the rows of 64-bit words have each bit; rows are summed 255 at a time in bytes."""
    rows = np.ascontiguousarray(h).view(np.uint8).reshape(len(h), 8 * h.shape[1])
    total = np.zeros(rows.shape[1] * 8, np.int64)
    for k in range(0, len(rows), 255 * 32):
        bits = np.unpackbits(rows[k : k + 255 * 32], axis=1, bitorder="little")
        full = len(bits) // 255 * 255
        total += bits[:full].reshape(-1, 255, bits.shape[1]).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
        total += bits[full:].sum(axis=0, dtype=np.uint8)
    return total


def fingerprint(text: bytes, n: int) -> int:
    """Signed 64-bit fingerprint: a bit is set where over half of the shingle hashes have it."""
    h = shingle_hashes(text, n)
    return int(np.packbits(2 * _ones(h[:, None]) > len(h), bitorder="little").view(np.int64)[0])


def set_fingerprint(h: np.ndarray) -> np.ndarray:
    """``LANES`` signed words of fingerprint over distinct hashes: the first from the hashes, the others from remixed ones."""
    lanes = np.empty((len(h), LANES), np.uint64)
    lanes[:, 0] = h
    for k in range(1, LANES):
        x = (h ^ (h >> np.uint64(29))) * np.uint64((0x9E3779B97F4A7C15 * (2 * k + 1)) % (1 << 64))
        lanes[:, k] = x ^ (x >> np.uint64(32))
    return np.packbits(2 * _ones(lanes) > len(h), bitorder="little").view(np.int64)


def with_fingerprint(docs: DataFrame, text: str, n: int, out: str = "fp", drop: tuple[str, ...] = ()) -> DataFrame:
    kept = [f for f in docs.schema.fields if f.name not in (*drop, out)]
    names = [f.name for f in kept]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text):
            values = pa.array([fingerprint(t, n) for t in texts_of(batch, text)], pa.int64())
            yield pa.RecordBatch.from_arrays([*[batch.column(batch.schema.get_field_index(c)) for c in names], values], [*names, out])

    return docs.mapInArrow(run, T.StructType([*kept, T.StructField(out, T.LongType())]))


def _signed(x: int) -> int:
    return x - (1 << BITS) if x >= 1 << (BITS - 1) else x


def references(radius: int) -> tuple[list[list[int]], list[int]]:
    """References by block, and wide ones; fixed by a seed."""
    rng = random.Random(SEED)
    cuts = [round(BITS * k / (radius + 2)) for k in range(radius + 3)]
    blocks = []
    for low, high in zip(cuts, cuts[1:], strict=False):
        bits = range(low, high)
        blocks.append([_signed(sum(1 << b for b in rng.sample(bits, len(bits) // 2))) for _ in range(IN_BLOCK)])
    return blocks, [_signed(rng.getrandbits(BITS)) for _ in range(WIDE)]


def distance(a: Column, b: Column | int) -> Column:
    return F.bit_count(a.bitwiseXOR(b if isinstance(b, Column) else F.lit(b).cast("long")))


def pivot_table(prints: DataFrame, radius: int) -> DataFrame:
    """(fp, keys, wide): one key for each pair of blocks from that pair's coordinates, and the wide coordinates."""
    blocks, wide = references(radius)
    fp = F.col("fp")
    zero = distance(fp, 0)
    rows = prints.select("fp", *[(distance(fp, r) - zero).alias(f"c{b}_{k}") for b, refs in enumerate(blocks) for k, r in enumerate(refs)])
    keys = [F.xxhash64(F.lit(k), *[F.col(f"c{b}_{j}") for b in pair for j in range(IN_BLOCK)]) for k, pair in enumerate(combinations(range(len(blocks)), 2))]
    return rows.select("fp", F.explode(F.array(*keys)).alias("key"), *[distance(fp, r).cast("byte").alias(f"w{k}") for k, r in enumerate(wide)])


def _points(fp: Column, reach: int) -> Column:
    """Structs (point, far) of everything within ``reach`` bits; ``far`` is the distance."""
    masks = [m for k in range(reach + 1) for m in combinations(range(BITS), k)]
    # the masks as a literal array: 65 for reach 1, 2081 for reach 2
    values = ",".join(f"struct({_signed(sum(1 << b for b in m))}L as m, {len(m)} as far)" for m in masks)
    return F.transform(F.expr(f"array({values})"), lambda x: F.struct(fp.bitwiseXOR(x["m"]).alias("point"), x["far"].alias("far")))


def links(prints: DataFrame, radius: int = 2) -> DataFrame:
    """Edges (u, v) over distinct fingerprints whose components are those of all pairs within ``radius`` bits."""
    rows = cut(pivot_table(prints, radius))
    sizes = rows.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    few = rows.join(sizes.where(F.col("n") <= CROWD).select("key"), "key")
    other = few.select("key", F.col("fp").alias("fp2"), *[F.col(f"w{k}").alias(f"v{k}") for k in range(WIDE)])
    near = F.col("fp") < F.col("fp2")
    for k in range(WIDE):
        near = near & (F.abs(F.col(f"w{k}") - F.col(f"v{k}")) <= radius)
    pairs = few.join(other, (few["key"] == other["key"]) & near & (distance(F.col("fp"), F.col("fp2")) <= radius))
    pairs = pairs.select(F.col("fp2").alias("u"), F.col("fp").alias("v")).distinct()
    crowd = rows.join(sizes.where(F.col("n") > CROWD).select("key"), "key").select("fp").distinct()
    near_by, far_by = radius // 2, radius - radius // 2
    met = cut(crowd.select("fp", F.explode(_points(F.col("fp"), far_by)).alias("p")).select("fp", "p.point", "p.far"))
    centre = met.where(F.col("far") <= near_by).groupBy("point").agg(F.min("fp").alias("m"))
    stars = met.join(centre, "point").where("fp <> m").select(F.col("fp").alias("u"), F.col("m").alias("v")).distinct()
    return pairs.unionByName(stars)


def near_duplicates(docs: DataFrame, doc_id: str, text: str, shingle: int, radius: int = 2) -> DataFrame:
    """(doc_id, fp, component_id), one row per row of ``docs``; component_id is the least id that links reach."""
    base = docs.select(docs[doc_id].alias("doc_id"), docs[text].alias("text"))
    prints = cut(with_fingerprint(base, "text", shingle, drop=("text",)))
    classes = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("least")))
    roots = components(links(classes.select("fp"), radius)).withColumnRenamed("node", "fp")
    rooted = classes.join(roots, "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    best = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    named = rooted.join(best, "root").select("fp", "component_id")
    return prints.join(named, "fp").select("doc_id", "fp", "component_id")


def shingle_set(text: bytes, n: int) -> np.ndarray:
    """The distinct shingle hashes, ascending; a text without words has the one hash zero."""
    h = np.unique(shingle_hashes(text, n))
    return h if len(h) else np.zeros(1, np.uint64)


def _node(h: np.ndarray) -> int:
    return _signed(xxhash.xxh3_64_intdigest(h.tobytes()))


def need(n: int, similarity: float) -> int:
    """Least overlap of a set of ``n`` with any set of that Jaccard similarity."""
    return max(1, math.ceil(similarity * n - 1e-9))


def prefix(h: np.ndarray, often: np.ndarray, similarity: float) -> np.ndarray:
    """The first hashes of a set in an order that all sets share (those of ``often`` last): two similar sets share one."""
    at = np.minimum(np.searchsorted(often, h), max(0, len(often) - 1))
    last = often[at] == h if len(often) else np.zeros(len(h), bool)
    return h[np.argsort(last, kind="stable")][: len(h) - need(len(h), similarity) + 1]


def _frequent(docs: DataFrame, shingle: int) -> np.ndarray:
    """Shingles found often in some ``LOOKED_AT`` documents; only the order of prefixes depends on them, no result does."""
    some = max(1, docs.count() // LOOKED_AT)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            for t in texts_of(batch, "text"):
                yield pa.RecordBatch.from_arrays([pa.array(shingle_set(t, shingle).view(np.int64))], ["h"])

    seen = docs.where(F.pmod(F.xxhash64("text", "doc_id"), F.lit(some)) == 0).select("text").mapInArrow(run, "h long")
    rows = seen.groupBy("h").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= OFTEN).orderBy(F.desc("n"), "h").limit(MOST_OFTEN).collect()
    return np.sort(np.array([r["h"] for r in rows], np.int64).view(np.uint64))


def _profile(docs: DataFrame, shingle: int) -> DataFrame:
    """(i, t, node, n, w0, lanes) of (i, t, text); ``node`` stands for the set of shingles, of ``n`` hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            node, n, w0, lanes = [], [], [], []
            for t in texts_of(batch, "text"):
                all_ = shingle_hashes(t, shingle)
                h = np.unique(all_) if len(all_) else np.zeros(1, np.uint64)
                node.append(_node(h))
                n.append(len(h))
                w0.append(int(np.packbits(2 * _ones(all_[:, None]) > len(all_), bitorder="little").view(np.int64)[0]))
                lanes.append(set_fingerprint(h))
            wide = pa.FixedSizeListArray.from_arrays(pa.array(np.concatenate(lanes) if lanes else np.zeros(0, np.int64)), LANES).cast(pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(node, pa.int64()), pa.array(n, pa.int64()), pa.array(w0, pa.int64()), wide], names=["i", "t", "node", "n", "w0", "lanes"])

    return docs.mapInArrow(run, "i long, t long, node long, n long, w0 long, lanes array<long>")


def _packed(sets: dict[int, np.ndarray], buckets: int) -> pa.RecordBatch:
    """One row for each bucket of keys: the nodes, how many keys each has there, and the keys."""
    nodes = np.fromiter(sets, np.int64, len(sets))
    keys = np.concatenate(list(sets.values()))
    owner = np.repeat(np.arange(len(sets)), [len(k) for k in sets.values()])
    bucket = (keys % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    keys, owner, bucket = keys[order], owner[order], bucket[order]
    cuts = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), len(bucket)]
    rows = []
    for a, b in zip(cuts, cuts[1:], strict=False):
        first = np.flatnonzero(np.diff(owner[a:b], prepend=-1))
        times = np.diff(np.append(first, b - a)).astype("<u4")
        rows.append((int(bucket[a]), nodes[owner[a:b][first]].tobytes(), times.tobytes(), keys[a:b].tobytes()))
    return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), (pa.int32(), pa.binary(), pa.binary(), pa.binary()), strict=True)], names=["bucket", "nodes", "times", "keys"])


def _shared(docs: DataFrame, total: int, shingle: int, similarity: float, often) -> DataFrame:
    """(key, node) of the prefix keys that several nodes have; ``total`` is the number of shingles."""
    parts = width(docs)
    buckets = max(parts, int(total * (1 - similarity)) // BUCKET_KEYS + 1)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, held = {}, 0
        for batch in slices(batches, "text"):
            for t in texts_of(batch, "text"):
                h = shingle_set(t, shingle)
                if (node := _node(h)) not in sets:
                    sets[node] = prefix(h, often.value, similarity)
                    held += len(sets[node])
            if held > BUCKET_KEYS:
                yield _packed(sets, buckets)
                sets, held = {}, 0
        if sets:
            yield _packed(sets, buckets)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (row for batch in batches for row in zip(*[c.to_pylist() for c in batch.columns], strict=True))
        for _, group in groupby(rows, key=lambda r: r[0]):
            packs = [(np.repeat(np.frombuffer(n, np.int64), np.frombuffer(m, "<u4")), np.frombuffer(k, np.int64)) for _, n, m, k in group]
            node, key = (np.concatenate(x) for x in zip(*packs, strict=True))
            order = np.lexsort((node, key))
            node, key = node[order], key[order]
            fresh = np.concatenate([[True], (np.diff(key) != 0) | (np.diff(node) != 0)])
            node, key = node[fresh], key[fresh]
            follows = np.diff(key) == 0
            several = np.append(follows, False) | np.insert(follows, 0, False)
            node, key = node[several], key[several]
            for a in range(0, len(key), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(key[a : a + 100_000]), pa.array(node[a : a + 100_000])], ["key", "node"])

    packed = docs.select("text").mapInArrow(pack, "bucket int, nodes binary, times binary, keys binary")
    return packed.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(meet, "key long, node long")


def _apart(a: str, b: str, lanes: int = LANES) -> Column:
    return sum((F.bit_count(F.get(a, F.lit(k)).bitwiseXOR(F.get(b, F.lit(k)))) for k in range(lanes)), F.lit(0))


def _may_be(similarity: float) -> Column:
    """Whether the sizes (nu, nv) and wide fingerprints (lu, lv) of a pair leave room for the similarity."""
    least = F.least("nu", "nv")
    allowed = F.lit(LANES * BITS)
    for n, bits in reversed(LOOSE):
        allowed = F.when(least >= n, bits).otherwise(allowed)
    return (least >= F.greatest("nu", "nv") * F.lit(similarity) - 1e-6) & (_apart("lu", "lv") <= allowed)


def _alike(similarity: float, shingle: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, a = None, None
        for batch in batches:
            u, v = [], []
            for x, y, p, q in zip(*[batch.column(k).to_pylist() for k in range(4)], strict=True):
                if y != last:
                    last, a = y, shingle_set(q.encode(), shingle)
                b = shingle_set(p.encode(), shingle)
                shared = len(np.intersect1d(a, b, assume_unique=True))
                if shared >= similarity * (len(a) + len(b) - shared) - 1e-9:
                    u.append(x)
                    v.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["u", "v"])

    return run


def _texts(base: DataFrame, classes: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, text) of some nodes."""
    wanted = cut(classes.select("node", "i", "t").join(nodes, "node"))
    wanted = F.broadcast(wanted) if wanted.count() <= FEW else wanted
    return base.join(wanted, ["i", "t"]).select("node", F.coalesce("text", F.lit("")).alias("text")).dropDuplicates(["node"])


def verified(pairs: DataFrame, classes: DataFrame, base: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """The pairs (u, v) of nodes whose sets of shingles have at least that Jaccard similarity, by the texts themselves."""
    mine = classes.select(F.col("node").alias("u"), F.col("n").alias("nu"), F.col("lanes").alias("lu"))
    other = classes.select(F.col("node").alias("v"), F.col("n").alias("nv"), F.col("lanes").alias("lv"))
    left = cut(pairs.join(mine, "u").join(other, "v").where(_may_be(similarity)).select("u", "v"))
    nodes = left.select(F.col("u").alias("node")).union(left.select("v")).distinct()
    texts = _texts(base, classes, nodes)
    size, many = nodes.count(), left.count()
    release(base.sparkSession)
    sides = max(CELLS, -(-size // CELL))
    if many > size * sides:
        return cut(_in_cells(left, texts, sides, similarity, shingle))
    a, b = (texts.select(F.col("node").alias(x), F.col("text").alias(f"t{x}")) for x in "uv")
    return cut(left.join(a, "u").join(b, "v").select("u", "v", "tu", "tv").mapInArrow(_alike(similarity, shingle), "u long, v long"))


def _in_cells(pairs: DataFrame, texts: DataFrame, sides: int, similarity: float, shingle: int) -> DataFrame:
    """The verified pairs, where a text has many partners: it goes to ``sides`` cells, one for each group of partners, not to every pair."""
    group = lambda c: F.pmod(F.xxhash64(c), F.lit(sides)).cast("int")
    none, every = F.lit(None).cast("string"), F.explode(F.sequence(F.lit(0), F.lit(sides - 1))).alias("k")
    cell = lambda g, h: (F.least(g, h) * sides + F.greatest(g, h)).alias("cell")
    spread = texts.select("node", "text", group("node").alias("g"), every)
    held = spread.select(cell(F.col("g"), F.col("k")), F.lit(0).alias("kind"), F.col("node").alias("u"), F.lit(0).cast("long").alias("v"), "text")
    asked = pairs.select(cell(group("u"), group("v")), F.lit(1).alias("kind"), "u", "v", none.alias("text"))
    rows = held.unionByName(asked).repartition(sides * sides, "cell").sortWithinPartitions("cell", "kind")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, sets = None, {}
        for batch in batches:
            found = []
            for cell, kind, u, v, text in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if cell != now:
                    now, sets = cell, {}
                if kind == 0:
                    if u not in sets:
                        sets[u] = frozenset(shingle_set(text.encode(), shingle).tolist())
                    continue
                a, b = sets[u], sets[v]
                shared = len(a & b)
                if shared >= similarity * (len(a) + len(b) - shared) - 1e-9:
                    found.append((u, v))
            yield pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], pa.int64()) for i in (0, 1)], ["u", "v"])

    return rows.mapInArrow(run, "u long, v long")


def _met(shared: DataFrame) -> DataFrame:
    """Each node with the least node that any of its keys has."""
    chosen = shared.groupBy("key").agg(F.min("node").alias("m"))
    return shared.join(chosen, "key").groupBy(F.col("node").alias("a")).agg(F.min("m").alias("b"))


def _met_again(rest: DataFrame, turn: int) -> DataFrame:
    """Each node with the nearest of its representatives in other components: those of its keys with its byte of the turn."""
    byte = F.shiftrightunsigned(F.get("lanes", F.lit(turn % LANES)), 8 * (turn // LANES) % BITS).bitwiseAND(F.lit(255))
    dealt = rest.select("key", "node", "c", F.slice("lanes", 1, 2).alias("lanes"), byte.alias("byte"))  # two lanes rank well enough
    member = F.struct("c", "node", "lanes")
    ends = dealt.groupBy("key", "byte").agg(F.min(member).alias("low"), F.max(member).alias("high")).where("low.c < high.c")
    met = dealt.join(ends, ["key", "byte"]).withColumn("other", F.when(F.col("low.c") != F.col("c"), F.col("low")).otherwise(F.col("high")))
    met = met.select("node", "lanes", F.col("other.node").alias("b"), F.col("other.lanes").alias("lb"))
    return met.groupBy(F.col("node").alias("a")).agg(F.min(F.struct(_apart("lanes", "lb", 2).alias("apart"), "b"))["b"].alias("b"))


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()


def _crossing(shared: DataFrame, roots: DataFrame) -> DataFrame:
    """Members of the keys on which several components still meet, with their component and the size of the key."""
    named = shared.join(roots.withColumnRenamed("root", "c"), "node", "left").withColumn("c", F.coalesce("c", "node"))
    open_ = named.groupBy("key").agg(F.min("c").alias("low"), F.max("c").alias("high"), F.count(F.lit(1)).alias("many")).where("low < high").select("key", "many")
    return cut(named.join(open_, "key").select("key", "node", "c", "many"))


def _whole(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    """Rows of whole cells (equal in the first three columns) as they stream in, and the first row of each row's cell."""
    held = None
    for batch in chain(batches, [None]):
        if batch is not None:
            held = batch if held is None else pa.concat_batches([held, batch])
        if held is None or not held.num_rows:
            continue
        new = np.any([np.diff(held.column(k).to_numpy()) != 0 for k in range(3)], axis=0)
        first = np.concatenate([[0], np.flatnonzero(new) + 1])
        done = held.num_rows if batch is None else int(first[-1])
        if done:
            yield held.slice(0, done), np.repeat(first, np.diff(np.append(first, held.num_rows)))[:done]
            held = held.slice(done)


def _pairs(first: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs of rows u < v of one cell each, about ``STEP`` at a time; ``first`` is the first row of each row's cell."""
    many = np.arange(len(first)) - first
    ends, a = np.cumsum(many), 0
    while a < len(first):
        before = int(ends[a] - many[a])
        b = max(a + 1, int(np.searchsorted(ends, before + STEP, side="right")))
        v = np.repeat(np.arange(a, b), many[a:b])
        yield first[v] + np.arange(len(v)) - np.repeat(ends[a:b] - many[a:b] - before, many[a:b]), v
        a = b


def _open(similarity: float):
    """Of rows (key, g, h, node, side, c, n, lanes, noted) those that some pair needs, up to ``c``.

    A pair has two components, sizes and fingerprints that allow the similarity, and no lesser key that both nodes note.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, first in _whole(batches):
            key, _, _, _, side, c, n = (rows.column(k).to_numpy() for k in range(7))
            lanes, noted = (rows.column(k).flatten().to_numpy().reshape(len(key), -1) for k in (7, 8))
            allowed = np.full(len(n), LANES * BITS)
            for least, bits in reversed(LOOSE):
                allowed[n >= least] = bits
            needed = np.zeros(len(n), bool)
            for u, v in _pairs(first):
                at = (c[u] != c[v]) & ((side[u] != side[v]) | (side[v] < 0)) & (np.minimum(n[u], n[v]) >= np.maximum(n[u], n[v]) * similarity - 1e-6)
                u, v = u[at], v[at]
                at = np.bitwise_count((lanes[u] ^ lanes[v]).view(np.uint64)).sum(axis=1, dtype=np.int64) <= np.maximum(allowed[u], allowed[v])
                u, v = u[at], v[at]
                before, mine, other = np.zeros(len(u), bool), noted[u], noted[v]
                for k in range(NOTED):
                    before |= (mine[:, k] < key[v]) & (other == mine[:, k : k + 1]).any(axis=1)
                needed[u[~before]] = needed[v[~before]] = True
            if needed.any():
                at = pa.array(np.flatnonzero(needed))
                yield pa.RecordBatch.from_arrays([rows.column(k).take(at) for k in range(6)], names=["key", "g", "h", "node", "side", "c"])

    return run


def _linked(node: np.ndarray, side: np.ndarray, c: np.ndarray, sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Pairs of one cell, similar enough, that link all its components which any such pair links; no more than its rows."""
    n = np.array([len(h) for h in sets])
    begin = np.cumsum(n) - n
    codes = np.unique(np.concatenate(sets), return_inverse=True)[1].astype(np.int32)
    mark = np.zeros(int(codes.max()) + 1, bool)
    c = np.unique(c, return_inverse=True)[1]
    found = []
    for v in range(1, len(n)):
        u = np.flatnonzero((c[:v] != c[v]) & ((side[:v] != side[v]) | (side[v] < 0)) & (np.minimum(n[:v], n[v]) >= np.maximum(n[:v], n[v]) * similarity - 1e-6))
        if not len(u):
            continue
        mine = codes[begin[v] : begin[v] + n[v]]
        mark[mine] = True
        starts = np.cumsum(n[u]) - n[u]
        shared = np.add.reduceat(mark[codes[np.repeat(begin[u] - starts, n[u]) + np.arange(int(n[u].sum()))]], starts, dtype=np.int64)
        mark[mine] = False
        for x in u[shared >= similarity * (n[u] + n[v] - shared) - 1e-9].tolist():
            if c[x] != c[v]:
                c[c == c[x]] = c[v]
                found.append((max(node[x], node[v]), min(node[x], node[v])))
    return found


def _small(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, text) with the texts compressed, since one may go to several cells."""
    small = zstandard.ZstdCompressor(level=3)
    for batch in slices(batches, "text"):
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([small.compress(t) for t in texts_of(batch, "text")], pa.binary())], names=["node", "text"])


def _link(similarity: float, shingle: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wide = zstandard.ZstdDecompressor()
        for rows, first in _whole(batches):
            node, side, c = (rows.column(k).to_numpy() for k in (3, 4, 5))
            found, starts = [], np.unique(first)
            for a, b in zip(starts.tolist(), [*starts[1:].tolist(), rows.num_rows], strict=True):
                sets = [shingle_set(wide.decompress(t), shingle) for t in rows.column(6).slice(a, b - a).to_pylist()]
                found += _linked(node[a:b], side[a:b], c[a:b], sets, similarity)
            yield pa.RecordBatch.from_arrays([pa.array([int(f[i]) for f in found], pa.int64()) for i in (0, 1)], ["u", "v"])

    return run


def _across(rest: DataFrame, classes: DataFrame, base: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """Verified links between the components that share a key, no more of them than rows.

    A key of many rows is dealt in parts, and every two parts meet in a cell. Sizes and fingerprints say which rows of a cell
    need their texts; these go to the cell, whose pairs are verified there and linked at once, so most pairs are never looked at.
    A pair of several keys is looked for in the least one alone, as far as the noted keys of both nodes show it.
    """
    size = F.least(F.lit(CELL), F.greatest(F.lit(PART), F.col("many") / F.lit(max(1, CELLS))))
    parts = F.ceil(F.col("many") / size).cast("int")
    noted = rest.groupBy("node").agg(F.slice(F.sort_array(F.collect_list("key")), 1, NOTED).alias("noted"))
    noted = noted.select("node", F.array(*[F.coalesce(F.get("noted", F.lit(k)), F.get("noted", F.lit(0))) for k in range(NOTED)]).alias("noted"))
    dealt = rest.join(classes.select("node", "n", "lanes"), "node").join(noted, "node")
    dealt = dealt.withColumn("s", F.pmod(F.xxhash64("node"), parts).cast("int")).withColumn("k", F.explode(F.sequence(F.lit(0), parts - 1)))
    side = F.when(F.col("s") == F.col("k"), -1).otherwise((F.col("s") > F.col("k")).cast("int")).alias("side")
    cells = dealt.select("key", F.least("s", "k").alias("g"), F.greatest("s", "k").alias("h"), "node", side, "c", "n", "lanes", "noted")
    held, by = "key long, g int, h int, node long, side int, c long", ("key", "g", "h")
    few = cut(cells.repartition(width(rest), *by).sortWithinPartitions(*by).mapInArrow(_open(similarity), held))
    texts = cut(_texts(base, classes, few.select("node").distinct()).mapInArrow(_small, "node long, text binary"))
    whole = few.join(texts, "node").select("key", "g", "h", "node", "side", "c", "text")
    return cut(whole.repartition(width(rest), *by).sortWithinPartitions(*by).mapInArrow(_link(similarity, shingle), "u long, v long"))


def similar_groups(docs: DataFrame, doc_id: str, text: str, shingle: int = 5, similarity: float = 0.8) -> tuple[DataFrame, DataFrame]:
    """Texts whose shingle sets have at least that Jaccard similarity, linked into groups.

    Returns (i, t) of the row that stays of each group, and (i, t) of all rows; see ``_keyed``.
    """
    base = _keyed(docs, doc_id, text).select("i", "t", "text")
    often = docs.sparkSession.sparkContext.broadcast(_frequent(docs.select(docs[doc_id].alias("doc_id"), docs[text].alias("text")), shingle))
    profiles = cut(_profile(base, shingle))
    classes = cut(profiles.groupBy("node").agg(F.min(F.struct("i", "t")).alias("r"), *[F.first(c).alias(c) for c in ("n", "w0", "lanes")]).select("node", "r.i", "r.t", "n", "w0", "lanes"))
    stands = classes.groupBy("w0").agg(F.min("node").alias("b"))
    left, right = (stands.select(F.col("w0").alias(n), F.col("b").alias(i)) for n, i in (("u", "a"), ("v", "b")))
    near = links(stands.select(F.col("w0").alias("fp")), 2).join(left, "u").join(right, "v").select("a", "b")
    near = near.unionByName(classes.join(stands, "w0").select(F.col("node").alias("a"), "b"))
    total = classes.agg(F.sum("n")).first()[0] or 0
    shared = cut(_shared(base, total, shingle, similarity, often))
    release(docs.sparkSession)
    edges = verified(_ordered(near.unionByName(_met(shared))), classes, base, shingle, similarity)
    roots = components(edges, few=FEW)
    # what stars left apart: further stars while whole keys would be too many pairs, then every pair across components
    rest, looks = _crossing(shared, roots), classes.select("node", "n", "lanes")
    before = math.inf
    for turn in range(TURNS):
        x = rest.groupBy("key").agg(F.max("many").alias("many")).agg(F.sum(F.col("many") * (F.col("many") - 1) / 2).alias("pairs"), F.sum("many").alias("rows")).first()
        pairs = x["pairs"] or 0
        if pairs <= EASY * (x["rows"] or 0) or pairs > (1 - SETTLES) * before:
            break
        before = pairs
        edges = edges.unionByName(verified(_ordered(_met_again(rest.join(looks, "node"), turn)), classes, base, shingle, similarity))
        roots = components(edges, few=FEW)
        rest = _crossing(rest.select("key", "node"), roots)
    if not rest.isEmpty():
        edges = edges.unionByName(_across(rest, classes, base, shingle, similarity))
        roots = components(edges, few=FEW)
    rooted = classes.select("node", "i", "t").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    kept = rooted.groupBy("root").agg(F.min(F.struct("i", "t")).alias("r")).select("r.i", "r.t")
    return kept, profiles.select("i", "t")


def hex16(fp: str = "fp") -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"), "doc_id", "text", shingle=3)
    return found.select("doc_id", hex16().alias("fingerprint"), "component_id")


def _keyed(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(i, t, text, row): the key of a row (its id, null ids last, and a hash of its text), its text, and all its columns."""
    key = F.coalesce(docs[doc_id].cast("long"), F.lit((1 << 63) - 1)), F.xxhash64(docs[text])
    return docs.select(key[0].alias("i"), key[1].alias("t"), docs[text].alias("text"), F.struct(*[docs[c] for c in docs.columns]).alias("row"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of similar documents stays: the one of the least id. Columns are unchanged, whatever their names."""
    kept, rows = similar_groups(docs, "doc_id", "text")
    often = rows.groupBy("i", "t").agg(F.count(F.lit(1)).alias("times"))
    kept = cut(kept.join(often, ["i", "t"]))
    keyed = _keyed(docs, "doc_id", "text").select("i", "t", "row")
    once = keyed.join(kept.where("times = 1"), ["i", "t"], "left_semi")
    repeated = keyed.join(kept.where("times > 1"), ["i", "t"], "left_semi").dropDuplicates(["i", "t"])
    return once.unionByName(repeated).select("row.*")
