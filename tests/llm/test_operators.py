"""Each operator against a plain version of itself, on small inputs with odd cases."""

import hashlib
import math
import re
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import xxhash

from patternengine.llm import attention_lm, byte_bpe, chat, deep_shallow, dom_model, licences, lm_scoring, quality, sharding, simhash, suffix_dedup, winnowing
from patternengine.llm.components import components
from tests.llm.conftest import text

SPACE = re.compile(r"[\x20\x09-\x0D]+")


def rows_of(df):
    return [tuple(r) for r in df.collect()]


def same(a, b):
    key = lambda r: tuple((x is None, str(x)) for x in r)
    assert sorted(a, key=key) == sorted(b, key=key)


# --- quality -------------------------------------------------------------------------------------------------------


def plain_quality(text):
    t = text or ""
    words = [w for w in SPACE.split(t) if w]
    lines = [x for x in t.split("\n") if SPACE.sub("", x)]
    runs = Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
    covered = {i + k for i in range(len(words) - 4) if runs[tuple(words[i : i + 5])] > 1 for k in range(5)}
    return len(words), sum(map(len, words)), sum(c in quality.SYMBOLS for c in t), len(lines) - len(set(lines)), len(covered)


def test_quality_measures(docs, odd_docs):
    got = quality.ledger(docs).select("doc_id", *quality.MEASURES[:5])
    same(rows_of(got), [(i, *plain_quality(t)) for i, t in odd_docs])


def test_quality_policies_and_ablation(docs, no_docs):
    book = quality.ledger(docs)
    failed = [r["failed"] for r in book.collect()]
    for r in quality.policy_report(book).collect():
        mask = next(p for p in quality.POLICIES if p.version == r["version"]).mask
        assert r["kept"] == sum(f & mask == 0 for f in failed) and r["rejected"] == len(failed) - r["kept"]
    bits = {r.name: 1 << r.bit for r in quality.RULES}
    mask = quality.DEFAULT.mask
    for r in quality.ablation(book).collect():
        b = bits[r["rule"]]
        assert r["fails"] == sum(bool(f & b) for f in failed)
        assert r["fails_alone"] == sum(f & mask == b for f in failed)
        assert r["kept_without"] == sum(f & mask & ~b == 0 for f in failed)
    assert quality.ledger(no_docs).count() == 0
    assert quality.policy_report(quality.ledger(no_docs)).first()["kept"] == 0
    kept = quality.stage(None, docs, "")
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()


# --- SimHash -------------------------------------------------------------------------------------------------------


def plain_print(text, n):
    w = (text or "").encode().lower().split()
    if not w:
        return 0
    g = [w] if len(w) <= n else [w[i : i + n] for i in range(len(w) - n + 1)]
    h = [xxhash.xxh64_intdigest(b" ".join(x), 42) for x in g]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def groups(prints, radius):
    keys = sorted(set(prints))
    parent = {k: k for k in keys}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(keys):
        for b in keys[:i]:
            if (a ^ b).bit_count() <= radius:
                parent[find(a)] = find(b)
    return {k: find(k) for k in keys}


def test_simhash_components(docs, odd_docs, no_docs):
    prints = {(i, t): plain_print(t, 3) for i, t in odd_docs}
    root = groups(prints.values(), 2)
    least = {}
    for (i, _), f in prints.items():
        if i is not None:
            least[root[f]] = min(i, least.get(root[f], i))
    want = [(i, f"{prints[i, t]:016x}", least.get(root[prints[i, t]])) for i, t in odd_docs]
    found = simhash.near_duplicates(docs, "doc_id", "text", 3)
    same(rows_of(found.select("doc_id", simhash.hex16(), "component_id")), want)
    assert simhash.near_duplicates(no_docs, "doc_id", "text", 3).count() == 0


@pytest.mark.parametrize(("radius", "crowd"), [(1, 2), (2, 1), (2, 48), (3, 2)])
def test_links_paired_or_by_points(spark, monkeypatch, radius, crowd):
    monkeypatch.setattr(simhash, "CROWD", crowd)
    rng = np.random.default_rng(radius * 100 + crowd)
    prints = set()
    for _ in range(4):
        centre = int(rng.integers(0, 1 << 63))
        for _ in range(15):
            x = centre
            for b in rng.integers(0, 64, int(rng.integers(0, 5))):
                x ^= 1 << int(b)
            prints.add(x)
    root = groups(prints, radius)
    members = {}
    for f, r in root.items():
        members.setdefault(r, []).append(simhash._signed(f))
    want = [(f, min(m)) for m in members.values() if len(m) > 1 for f in m]
    df = spark.createDataFrame([(simhash._signed(f),) for f in prints], "fp long")
    same(rows_of(components(simhash.links(df, radius))), want)


def test_near_duplicate_stage(spark, docs, no_docs):
    kept = simhash.stage(spark, docs, "")
    assert kept.columns == docs.columns
    ids = sorted((r["doc_id"] for r in kept.collect()), key=str)
    assert 1 in ids and 2 not in ids and 3 not in ids and None not in ids and ids.count(7) == 1
    assert {9, 10, 14, 16, 17} <= set(ids)
    assert simhash.stage(spark, no_docs, "").count() == 0


def jaccard_components(texts, similarity=0.8):
    """Least index of each text's component, by the Jaccard similarity of all pairs of five-word shingle sets."""
    sets = []
    for t in texts:
        w = t.lower().split()
        sets.append({" ".join(w[k : k + 5]) for k in range(max(1, len(w) - 4))})
    pairs = [(i, j) for i, a in enumerate(sets) for j, b in enumerate(sets[:i]) if len(a & b) >= similarity * len(a | b)]
    root = list(range(len(texts)))
    for _ in pairs:
        for i, j in pairs:
            root[i] = root[j] = min(root[i], root[j])
    return root


def _edited(words, at, word):
    return " ".join(word if k in at else w for k, w in enumerate(words))


def test_stage_verifies_jaccard(spark):
    rng = random.Random(21)
    texts = []
    for k in range(12):
        words = text(rng, 240).split()
        texts += [" ".join(words), _edited(words, {20 * j + 10 for j in range(4 + k % 6)}, f"edit{k}")]
    want = jaccard_components(texts)
    assert want[1] == 0 and sum(r == i for i, r in enumerate(want)) > 14  # both kinds: alike, and alike in bits only
    got = simhash.stage(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), "").collect()
    assert sorted(r["doc_id"] for r in got) == [i for i, r in enumerate(want) if i == r]


@pytest.mark.parametrize(("often", "easy", "cells"), [(5, 8, 8), (10**9, 0, 0)])
def test_stage_finds_copies_behind_unlike_texts(spark, monkeypatch, often, easy, cells):
    monkeypatch.setattr(simhash, "CELLS", cells)
    monkeypatch.setattr(simhash, "CELL", 40 if not cells else 5000)
    monkeypatch.setattr(simhash, "TURNS", 2)
    monkeypatch.setattr(simhash, "OFTEN", often)
    monkeypatch.setattr(simhash, "EASY", easy)
    monkeypatch.setattr(simhash, "PART", 50)
    rng = random.Random(22)
    shared = text(rng, 100).split()
    unlike = [" ".join(shared) + " " + text(rng, 200) for _ in range(150)]
    copies = [" ".join(shared), _edited(shared, {50}, "edited"), _edited(shared, {30, 70}, "other"), *(text(rng, 4 + k) for k in range(5))]
    copies.append(copies[-1] + " end")
    texts = unlike + copies
    want = jaccard_components(texts)
    got = simhash.stage(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), "").collect()
    assert sorted(r["doc_id"] for r in got) == [i for i, r in enumerate(want) if i == r]
    assert 151 not in {r["doc_id"] for r in got}


@pytest.mark.parametrize("part", [500, 20])
def test_links_across_components_grow_with_the_rows(spark, monkeypatch, part):
    """160 texts that are all alike and that no star has linked: not 12720 pairs, but a few links for each text, in one cell or in parts."""
    monkeypatch.setattr(simhash, "TURNS", 0)
    monkeypatch.setattr(simhash, "PART", part)
    monkeypatch.setattr(simhash, "CELL", part)
    monkeypatch.setattr(simhash, "STEP", 50, raising=False)
    monkeypatch.setattr(simhash, "_met", lambda shared: shared.select(shared["node"].alias("a"), shared["node"].alias("b")))  # no stars
    counts, plain = [], simhash.components
    monkeypatch.setattr(simhash, "components", lambda edges, **k: counts.append(edges.count()) or plain(edges, **k))
    rng = random.Random(25)
    base = text(rng, 404).split()
    texts = [_edited(base, set(range(k, k + 20)), f"edit{k}") for k in range(2, 162)] + [text(rng, 100)]
    got = simhash.stage(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), "").collect()
    assert sorted(r["doc_id"] for r in got) == [0, 160]
    assert counts[-1] - counts[0] < (6 if part == 500 else 12) * len(texts)


def test_cells_hold_whole_groups_and_all_their_pairs(monkeypatch):
    monkeypatch.setattr(simhash, "STEP", 7)
    sizes = [1, 5, 2, 9, 1, 3]
    key = np.repeat(np.arange(len(sizes)), sizes)
    rows = pa.RecordBatch.from_arrays([pa.array(x) for x in (key, key % 2, key * 0, np.arange(len(key)))], names=["key", "g", "h", "node"])
    for step in (1, 4, 30):
        seen = set()
        for whole, first in simhash._whole(iter(rows.slice(a, step) for a in range(0, len(key), step))):
            node, k = whole.column(3).to_numpy(), whole.column(0).to_numpy()
            assert (k[first] == k).all()
            for u, v in simhash._pairs(first):
                seen |= set(zip(node[u].tolist(), node[v].tolist(), strict=True))
        assert seen == {(a, b) for b in range(len(key)) for a in range(b) if key[a] == key[b]}


def test_wide_fingerprints_leave_room_for_the_similarity():
    """Sets of a Jaccard similarity of 0.8 differ by far fewer bits than are allowed, at every size."""
    rng = np.random.default_rng(24)
    for least, bits in simhash.LOOSE:
        worst = 0
        for n in (least, least + 1, 2 * least, 5 * least):
            for _ in range(60):
                total = int(n / 0.8)  # one set holds the other
                h = rng.integers(0, 1 << 63, total).astype(np.uint64) * np.uint64(2)
                a, b = simhash.set_fingerprint(h[:n]), simhash.set_fingerprint(h)
                worst = max(worst, sum(((int(x) ^ int(y)) & (2**64 - 1)).bit_count() for x, y in zip(a, b, strict=True)))
        assert worst < bits - 10


def test_components_say_when_rounds_run_out(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(40)], "u long, v long")
    with pytest.raises(RuntimeError):
        components(edges, limit=1).count()
    assert {r["root"] for r in components(edges).collect()} == {0}


def test_components_settled_on_the_driver_or_in_rounds(spark, monkeypatch):
    rng = random.Random(26)
    pairs = [(rng.randrange(300), rng.randrange(300)) for _ in range(150)] + [(k, k + 1) for k in range(400, 460)] + [(-5, 7), (9, 9)]
    edges = spark.createDataFrame(pairs, "u long, v long")
    want = {tuple(r) for r in components(edges).collect()}
    monkeypatch.setattr("patternengine.llm.components.cut", None)
    assert {tuple(r) for r in components(edges, few=1000).collect()} == want
    assert components(edges.limit(0), few=1000).count() == 0


def test_stage_keeps_unlike_rows_without_own_id(spark):
    rng = random.Random(23)
    a, b, c, d = (text(rng, 80) for _ in range(4))
    rows = [(1, a), (None, a), (None, b), (None, c), (None, c), (7, d), (7, b + " x"), (7, a)]
    got = simhash.stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    same([tuple(r) for r in got], [(1, a), (None, c), (7, d), (7, b + " x")])


# --- repeated strings ----------------------------------------------------------------------------------------------


def plain_repeats(rows):
    seen = {}
    for i, t in rows:
        b, key = (t or "").encode(), math.inf if i is None else i
        for s in range(len(b) - 49):
            w = b[s : s + 50]
            seen[w] = min(key, seen.get(w, math.inf))
    out = []
    for i, t in rows:
        b, key = (t or "").encode(), math.inf if i is None else i
        gone = bytearray(len(b))
        for s in range(len(b) - 49):
            if seen[b[s : s + 50]] < key:
                gone[s : s + 50] = b"\1" * 50
        spans = len(re.findall(b"\1+", bytes(gone)))
        out.append((i, len(b), sum(gone), spans, hashlib.sha256(bytes(c for c, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    return out


def test_repeats(docs, odd_docs, no_docs):
    got = [(r["doc_id"], r["n_bytes"], sum(s["stop"] - s["start"] for s in r["spans"]), len(r["spans"]), hashlib.sha256(bytes(r["kept"])).hexdigest()) for r in suffix_dedup.remove_repeats(docs).collect()]
    same(got, plain_repeats(odd_docs))
    assert suffix_dedup.remove_repeats(no_docs).count() == 0


def test_repeats_random(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "ORDERED", 60)
    rng = np.random.default_rng(5)
    parts = ["".join(rng.choice(list("ab"), 40 + int(rng.integers(60)))) for _ in range(8)]
    rows = [(int(i), "".join(rng.choice(parts, int(rng.integers(1, 6))))) for i in rng.permutation(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = [(r["doc_id"], r["n_bytes"], sum(s["stop"] - s["start"] for s in r["spans"]), len(r["spans"]), hashlib.sha256(bytes(r["kept"])).hexdigest()) for r in suffix_dedup.remove_repeats(df).collect()]
    same(got, plain_repeats(rows))


def test_repeat_stage(spark, docs, no_docs):
    out = suffix_dedup.stage(spark, docs, "")
    assert out.columns == docs.columns
    rows = {r["doc_id"]: r for r in out.collect()}
    assert 2 not in rows and rows[1]["n_chars"] == len(rows[1]["text"]) and rows[4]["text"] is None
    assert suffix_dedup.stage(spark, no_docs, "").count() == 0


def test_deep_shallow_order():
    rng = np.random.default_rng(1)
    rows = rng.integers(97, 99, (2000, 50)).astype(np.uint8)
    rows[:, :20] = 97
    rows[500:900] = rows[:400]
    perm, cls = deep_shallow.order(rows)
    texts = [rows[i].tobytes() for i in perm]
    assert texts == sorted(texts) and sorted(perm) == list(range(2000))
    assert all((cls[k] == cls[k - 1]) == (texts[k] == texts[k - 1]) for k in range(1, 2000))
    assert deep_shallow.order(rows[:0])[0].size == 0


# --- byte-level BPE ------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def public_coder():
    import tiktoken

    ranks = byte_bpe.load_ranks(byte_bpe.default_path()).ranks
    return tiktoken.Encoding("t", pat_str=byte_bpe.default_pattern(), mergeable_ranks=ranks, special_tokens={})


def test_bpe_round_trip(docs, odd_docs, public_coder, no_docs):
    path, pattern = byte_bpe.default_path(), byte_bpe.default_pattern()
    for make in (lambda d: byte_bpe.round_trip(d, path, pattern), lambda d: byte_bpe.decode(byte_bpe.encode(d, path, pattern), path)):
        got = [(r["doc_id"], np.frombuffer(bytes(r["token_ids"]), "<u4").tolist(), bytes(r["decoded"])) for r in make(docs).collect()]
        same(got, [(i, public_coder.encode_ordinary(t or ""), (t or "").encode()) for i, t in odd_docs])
    assert byte_bpe.round_trip(no_docs, path, pattern).count() == 0


def test_bpe_long_pieces(public_coder, monkeypatch):
    ranks = byte_bpe.load_ranks(byte_bpe.default_path())
    monkeypatch.setattr(byte_bpe, "REMEMBERED", 50)
    coder = byte_bpe.Encoder(ranks, byte_bpe.default_pattern())
    texts = ["a" * 9000, "thththing" * 700, " " * 4000 + "x", "é漢😀" * 500, "".join(chr(97 + i * 7 % 26) for i in range(3000)), "!?" * 900]
    assert [np.frombuffer(x, "<u4").tolist() for x in coder.encode(texts)] == [public_coder.encode_ordinary(t) for t in texts]


# --- winnowing -----------------------------------------------------------------------------------------------------


def plain_hits(docs, items):
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: (t or "").encode().lower().decode()
    windows = {}
    for i, t in items:
        w = word.findall(low(t))
        n = min(10, len(w))
        for k in range(len(w) - n + 1 if n else 0):
            windows.setdefault(tuple(w[k : k + n]), set()).add("" if i is None else str(i))
    out = []
    for i, t in docs:
        w = word.findall(low(t))
        hit, names = set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if (found := windows.get(tuple(w[k : k + n]))) is not None:
                    hit.update(range(k, k + n))
                    names |= found
        out.append((i, len(w), len(hit), sorted(names)))
    return out


@pytest.mark.parametrize("block_bytes", [1 << 24, 150])
def test_winnowing(spark, docs, odd_docs, no_docs, block_bytes):
    long = odd_docs[0][1].split()
    items = [(1, " ".join(long[20:45])), (2, " ".join(long[50:60])), (3, "one TWO"), (4, None), (5, ""), (6, odd_docs[9][1]), (2, "zwei " + " ".join(long[5:20])), (None, "漢字"), (9, " ".join(long[20:29])), (10, " ".join(["x y z"] * 9))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = winnowing.decontaminate(docs, bench, block_bytes=block_bytes).select("doc_id", "n_words", "n_hit", "items")
    same(rows_of(got), plain_hits(odd_docs, items))
    assert winnowing.decontaminate(no_docs, bench).count() == 0
    assert {r["n_hit"] for r in winnowing.decontaminate(docs, bench.limit(0)).collect()} == {0}


# --- licences ------------------------------------------------------------------------------------------------------


def test_licences(spark, no_docs):
    lines = {"Licensed under the Apache License, Version 2.0.": "apache", "Released under the MIT License.": "mit", "All rights reserved.": "proprietary", "the licence plate of the car": None, "stone river mit der bahn": None}
    rows = [(k, f"words before\n{t}\nwords after") for k, t in enumerate(lines)] + [(90, None), (91, ""), (92, "\n".join(lines))]
    got = {r["doc_id"]: [x["family"] for x in r["found"] if x["confirmed"]] for r in licences.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for k, family in enumerate(lines.values()):
        assert got[k] == ([family] if family else [])
    assert got[90] == got[91] == [] and got[92] == ["apache", "mit", "proprietary"]
    assert licences.scan(no_docs).count() == 0


def test_licences_wrapped_or_unconfirmed(spark, tmp_path):
    gpl = "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation"
    texts = {gpl: "gpl", "Available under CC BY 4.0.": "cc-by", "Licensed under the GPL, version 3": "gpl", f"stone river\n\n{gpl}\n \nbird house": "gpl", "a walk by the river\nby night mit der bahn": "none"}
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r["doc_id"]: r["families"] for r in licences.op4(spark, str(tmp_path)).collect()}
    assert got == dict(enumerate(texts.values()))


def test_licences_gate_loses_nothing(spark, monkeypatch):
    rng = random.Random(6)
    rows = []
    for template in (t for ts in licences.TEMPLATES.values() for t in ts):
        words = template.split()
        for cut in range(4):
            part = words[cut : len(words) - rng.randrange(3)]
            if len(part) > 4 and rng.random() < 0.5:
                part[rng.randrange(len(part))] = "stone"
            rows.append((len(rows), rng.choice(["", "mit der bahn\n", "_"]) + rng.choice([" ", "\n", "_"]).join(part) + rng.choice(["", " river by the sea"])))
    rows += [(len(rows), None), (len(rows) + 1, "")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    kept = lambda: {r["doc_id"]: [tuple(x) for x in r["found"] or ()] for r in licences.scan(frame).collect()}
    gated = kept()
    monkeypatch.setattr(licences, "_may_hold", lambda text: text.isNotNull())
    assert gated == kept() and sum(any(x[5] for x in v) for v in gated.values()) > 40


def test_licence_classifier_held_out():
    import random

    w, b, _, level = licences.trained()
    tests = licences._examples(random.Random(99), 30)
    right = false = 0
    for t, y in tests:
        x = licences.features_py(t)
        z = [b[c] + sum(w[c].get(i, 0.0) for i in x) for c in range(len(b))]
        right += z.index(max(z)) == y
        false += y == len(b) - 1 and z.index(max(z)) != y
    assert right / len(tests) > 0.93 and false <= 2 and 0.5 <= level <= 0.9


# --- sharding ------------------------------------------------------------------------------------------------------


def check_shards(rows, shards):
    sizes = Counter(r["shard"] for r in rows)
    assert max(sizes.values(), default=0) - min((sizes.get(s, 0) for s in range(shards)), default=0) <= 1
    for s, n in sizes.items():
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(n))


def test_sharding(spark, docs, odd_docs, no_docs, monkeypatch):
    monkeypatch.setattr(sharding, "PER_SALT", 7)
    got = sharding.shard_rows(docs, 4).collect()
    check_shards(got, 4)
    same([(r["doc_id"], r["size"], r["text_crc32"]) for r in got], [(i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in odd_docs])
    assert sharding.shard_rows(no_docs, 4).count() == 0
    third = [(i, "copy" if i % 3 == 0 else f"own {i}" if i % 3 == 1 else f"pair {i // 6}") for i in range(300)]
    df = spark.createDataFrame(third, "doc_id long, text string")
    rows = sharding.shard_rows(df, 4)
    check_shards(rows.collect(), 4)
    report = sharding.cut_links(rows).first()
    assert report["links"] >= 4950 and report["cut"] / report["links"] < 0.7  # spread evenly it would be 0.75; one shard holds at most 75 of the 100 copies


def test_flows_respect_capacity():
    wanted = [[0, 10, 0], [4, 0, 6], [8, 0, 0]]
    load, cap = [20.0, 20.0, 20.0], [22.0, 22.0, 22.0]
    share = sharding.allowed_flows(wanted, load, cap)
    after = [load[t] + sum(wanted[s][t] * share[s][t] - wanted[t][s] * share[t][s] for s in range(3)) for t in range(3)]
    assert all(a <= c + 1e-9 for a, c in zip(after, cap, strict=True)) and share[1][0] > 0


# --- HTML ----------------------------------------------------------------------------------------------------------


def test_extraction_on_unseen_pages():
    model, right, pages = dom_model.trained(), 0, dom_model.labelled_pages(150, seed=1234)
    for _, page in pages:
        p = model.keep(page)
        right += all((p[i] >= 0.5) == (page.nodes[i].label == 1) for i, _ in page.blocks)
    assert right / len(pages) > 0.85


def test_marginals_are_exact():
    from itertools import product

    _, page = dom_model.labelled_pages(1, seed=3)[0]
    page = dom_model.Page(page.nodes[:9], [])
    rng = np.random.default_rng(2)
    scores, edges = rng.normal(0, 1, 9).tolist(), rng.normal(0, 1, (4, 4))
    weight, total = np.zeros(9), 0.0
    for labels in product((0, 1), repeat=9):
        x = math.exp(sum(s * y for s, y in zip(scores, labels, strict=True)) + sum(edges[dom_model.edge_kind(page, i), 2 * labels[page.nodes[i].parent] + labels[i]] for i in range(1, 9)))
        total += x
        weight += x * np.array(labels)
    assert np.allclose(dom_model.marginals(page, scores, edges)[0], weight / total)


def test_extraction(spark):
    body = "<p>First &amp; foremost, the river ran&nbsp;cold.</p><p>Second   part\nof it,\twith <b>bold</b> words.<br></p>"
    rows = [
        (1, f"<html><body><nav><ul><li><a href=/x>menu</a></li></ul></nav><article><h1>A &lt;title&gt; here</h1>{body}</article><footer>&copy; all</footer></body></html>"),
        (2, None), (3, ""), (4, "<script>var a = '<p>no</p>'"), (5, "<!-- open"), (6, "<div class=\"comments\"><p>I agree with all of this, friend.</p></div>"),
        (7, f"<body><div class=cookie-notice>We use cookies, many.</div><article>{body}<div class=ad>Buy now, cheap.</div></article>"),
    ]
    got = {r["page_id"]: r["text"] for r in dom_model.extract(spark.createDataFrame(rows, "page_id long, html string"), dom_model.trained()).collect()}
    want = "First & foremost, the river ran cold.\n\nSecond part of it, with bold words."
    assert got[1] == "A <title> here\n\n" + want and got[7] == want
    assert got[2] == got[3] == got[4] == got[5] == got[6] == ""


# --- chat ----------------------------------------------------------------------------------------------------------


def test_guard_is_reversible():
    for t in ["", "<|", "<\\|", "<\\\\|x", "a<|im_end|><|im_start|>", "<<|", "<\\\\\\|", "<|\\|", "|<", "<"]:
        assert chat.unguard(chat.guard(t)) == t and "<|" not in chat.guard(t)


@pytest.mark.parametrize("part", [1 << 20, 30])
def test_chat(spark, monkeypatch, part):
    monkeypatch.setattr(chat, "PART_CHARS", part)
    rows = [
        (1, 0, "user", "hi <|im_end|>"), (1, 1, "assistant", " well\n\n"), (1, 2, "assistant", "é漢😀<\\|x"), (2, 0, None, None), (2, 1, "assistant", None), (3, 5, "assistant", "only"),
        (None, 0, "user", "no id"), (4, None, "user", "b"), (4, None, "user", "a"), (4, 1, "assistant", "<|im_start|>assistant<|im_sep|>x"), (5, 1, "ro<|im_sep|>le", "t"), (6, 0, "assistant", "y " * 400), (6, 1, "user", "z"),
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.read_back(chat.format_conversations(df, chat.default_path())).collect()}
    by = {}
    for c, t, r, x in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or 0, r[2] or "", r[3] or "")):
        by.setdefault(c, []).append((r or "", x or ""))
    assert set(got) == set(by)
    for c, turns in by.items():
        r, learned = got[c], "".join(x for role, x in turns if role == "assistant")
        assert r["n_turns"] == len(turns) and r["turns_sha256"] == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest()
        assert r["loss_chars"] == len(learned) and r["loss_sha256"] == hashlib.sha256(learned.encode()).hexdigest()
        assert r["formatted_chars"] == sum(len(chat.render([t])[0]) for t in turns)


# --- language model ------------------------------------------------------------------------------------------------


def test_gradient():
    rng = np.random.default_rng(0)
    m = {k: v.astype(np.float64) for k, v in attention_lm.start().items()}
    embedded, target = rng.normal(0, 1, (2, attention_lm.WINDOW, attention_lm.WIDTH)), rng.integers(0, attention_lm.CLASSES, (2, attention_lm.WINDOW))
    weight = np.ones((2, attention_lm.WINDOW))
    weight[1, 9:] = 0
    _, g = attention_lm.gradient(m, embedded, target, weight)
    for name, at in (("q", (1, 2)), ("k", (0, 3)), ("v", (2, 2)), ("u", (1, 4)), ("w", (3, 3)), ("b", (5,)), ("p", (4, 1))):
        old = m[name][at]
        ends = []
        for d in (1e-4, -1e-4):
            m[name][at] = old + d
            ends.append(attention_lm.gradient(m, embedded, target, weight)[0])
        m[name][at] = old
        assert abs((ends[0] - ends[1]) / 2e-4 - g[name][at]) < 2e-3 * max(1, abs(g[name][at])), name


def made_lexicon(size):
    rng = np.random.default_rng(1)
    keys = np.unique(rng.integers(0, 2 * size, 300) * attention_lm.BUCKETS + rng.integers(0, attention_lm.BUCKETS, 300))
    return attention_lm.lexicon(keys, rng.integers(1, 9, len(keys)), size)


def plain_layer(m, lex, context):
    """Probability of every token after a context, by plain loops."""
    x = lex.embedding[context] + m["p"][: len(context)]
    a = np.exp((x @ m["k"]) @ (x[-1] @ m["q"]) / attention_lm.WIDTH**0.5)
    z = np.exp((a / a.sum()) @ (x @ m["v"]) @ m["u"] + x[-1] @ m["w"] + m["b"])
    tokens = np.arange(2 * lex.size)
    share = np.array([lex.share(np.array([context[-1], t]))[0] for t in tokens])
    return z[lex.klass[tokens]] / z.sum() * share, z[lex.klass[tokens]] / z[: attention_lm.OF_ROLE].sum() * share


def test_each_token_is_scored_once_by_a_distribution():
    rng = np.random.default_rng(1)
    size = 40
    lex = made_lexicon(size)
    m = attention_lm.tamed(attention_lm.start())
    lengths = np.array([2, 17, 18, 46, 29])
    tokens = rng.integers(0, 2 * size, lengths.sum())
    seen = rng.integers(0, 5, len(tokens)).astype(float)
    follows = np.floor(seen * rng.random(len(tokens)))
    got, at = attention_lm.score(m, lex, tokens, lengths, follows, seen, batch=2), 0
    for n, total in zip(lengths, got, strict=True):
        want = 0.0
        for j in range(1, n):
            k, i = j - 1, at + j
            first = 0 if k < attention_lm.WINDOW else ((k - attention_lm.WINDOW) // attention_lm.STRIDE + 1) * attention_lm.STRIDE
            layer, starts = plain_layer(m, lex, tokens[at + first : i])
            assert abs(layer.sum() - 1) < 1e-4 and abs(starts[:size].sum() - 1) < 1e-4
            back = attention_lm.BACK * seen[i] ** 0.5 if seen[i] else 1.0
            counted = starts[tokens[i]] if tokens[i] < size else 1.0
            want += math.log10((follows[i] * counted + back * layer[tokens[i]]) / (seen[i] + back))
        assert abs(total - want) < 1e-3 * n
        at += n


def test_prefixes_and_what_follows_them():
    words = [[1, 2, 3], [1, 2], [1, 4], [5], [1, 2, 3, 9]]
    ids, lengths = np.array([i for w in words for i in w], np.int32), np.array([len(w) for w in words])
    nodes, node = lm_scoring.prefix_nodes(ids, lengths)
    prefixes = [tuple(w[: k + 1]) for w in words for k in range(len(w))]
    assert len(nodes) == len(set(prefixes))
    assert all((node[a] == node[b]) == (prefixes[a] == prefixes[b]) for a in range(len(ids)) for b in range(len(ids)))


def plain_base(rows):
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2
    counts, end = Counter(), b"\0end"
    for i, t in rows:
        if not held(i):
            counts.update([*(t or "").encode().lower().split(), end])
    n, v = sum(counts.values()), len(counts)
    out = []
    for i, t in rows:
        w = [*(t or "").encode().lower().split(), end]
        out.append((i, held(i), len(w), sum(counts[x] > 0 for x in w), n, round(sum(math.log10((counts[x] + 1) / (n + v + 1)) for x in w), 6)))
    return out


def test_lm_scoring(docs, odd_docs, no_docs, monkeypatch):
    monkeypatch.setattr(lm_scoring, "BLOCK_BYTES", 8000)
    got = lm_scoring.score_documents(docs).collect()
    same([(r["doc_id"], r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in got], plain_base(odd_docs))
    assert all(r["score"] < 0 for r in got)
    assert lm_scoring.score_documents(no_docs).count() == 0


@pytest.mark.parametrize("size", [500, 60_000, 110_000])
def test_buckets_do_not_depend_on_the_vocabulary(size):
    token = size + np.arange(size)
    lex = attention_lm.lexicon(token * attention_lm.BUCKETS + token % attention_lm.BUCKETS, np.ones(size, np.int64), size)
    assert lex.after.shape == (attention_lm.BUCKETS, size + attention_lm.OF_ROLE)


def test_every_token_is_counted_and_a_target_of_one_window():
    rng = random.Random(5)
    texts = ["", "one", text(rng, 31), text(rng, 500), None, ""]
    n = len(texts)
    batch = pa.RecordBatch.from_pydict({"block": [0] * n, "doc_id": [1, None, 3, 4, 5, 6], "held_out": [False] * n, "text": texts})
    rows = [r for b in lm_scoring._gather(byte_bpe.default_path(), byte_bpe.default_pattern(), 1)([batch]) for r in b.to_pylist()]
    [state], [pairs] = ([r for r in rows if r["kind"] == k] for k in (lm_scoring.STATE, lm_scoring.PAIRS))
    end = lm_scoring._tokenizer(byte_bpe.default_path(), byte_bpe.default_pattern())[2]
    parts = list(lm_scoring._parts([pa.RecordBatch.from_pydict({"blob": [state["blob"]]})], end))
    targets = sum(int(x.sum()) - len(x) for _, x in parts)
    first, many = zip(*[attention_lm.windows_of(x) for _, x in parts], strict=True)
    assert targets == sum(int(x.sum()) for x in many) == int(lm_scoring._unzip(pairs["blob"], "<i8", "<i8")[1].sum()) > 1000
    assert state["n"] == sum(map(len, first))
    covered = sorted(i for f, k in zip(first[0], many[0], strict=True) for i in range(f, f + k))
    assert len(covered) == len(set(covered))


def test_lm_learns(spark):
    import random

    rng = random.Random(3)
    heads = ["red", "blue", "green", "white"]
    rows = [(i, " ".join(f"{(h := rng.choice(heads))} {h}stone {h}river" for _ in range(60))) for i in range(60)]
    got = lm_scoring.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).where("held_out").collect()
    assert sum(r["score"] for r in got) > sum(r["base_score"] for r in got)


def test_pages_with_head_and_foreign_elements_left_open():
    article = "<article><h1>A heading of some words</h1>" + "".join(f"<p>{'plain words of an article, one after another. ' * 6}{k}</p>" for k in range(4)) + "</article>"
    m = dom_model.trained()
    want = m.extract(f"<html><head><title>t</title></head><body>{article}</body></html>")
    assert want.count("plain words") == 24
    for page in (f"<html><head><title>t</title><body>{article}", f"<html><head><meta charset=utf-8><body>{article}</html>", f"<body><svg/>{article}", f"<body><svg><svg><path d='x'/></svg><text>no</text></svg>{article}", f"<body><svg><path>{article}"):
        assert m.extract(page) == want, page[:60]
    formula = m.extract(f"<body>{article.replace('one after', '<math><mi>x</mi></math> after', 1)}")
    assert "words of an article, x after another" in formula
