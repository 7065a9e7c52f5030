import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from audience.llm import simhash
from audience.llm.components import connected_components


def plain_fingerprint(text):
    import re

    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall("[^\x20\x09-\x0d]+", low)
    if not words:
        return 0
    grams = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


@pytest.mark.parametrize("text", [None, "", " \n", "One", "a b c", "a b c d", "A b\tc d\x0be f É g", "x " * 50, "é b c d e f"])
def test_fingerprint(text):
    assert simhash.fingerprint(text) == plain_fingerprint(text)


def brute(values, budget):
    root = list(range(len(values)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(values)):
        for j in range(i):
            if (values[i] ^ values[j]).bit_count() <= budget:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(values))]


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 2**32), st.integers(1, 120), st.integers(0, 9), st.integers(4, 1000))
def test_trie_join(seed, n, flips, frontier):
    rng = np.random.default_rng(seed)
    base = rng.integers(0, 2**63, max(1, n // 10), dtype=np.uint64)
    values = np.array(sorted(set(int(base[rng.integers(len(base))]) ^ sum(1 << int(b) for b in set(rng.integers(0, 64, flips).tolist())) for _ in range(n))), np.uint64)
    k = len(values)
    got = simhash.trie_join(np.zeros(k, int), np.full(k, 2), values, 64, 4, frontier)
    assert got.tolist() == brute(values.tolist(), 4)


def clouds(n=1500):
    rng = np.random.default_rng(3)
    out = set()
    for c in rng.integers(-(2**63), 2**63, 12):
        for _ in range(n // 12):
            x = int(c) & (2**64 - 1)
            for b in rng.integers(0, 64, 3):
                x ^= 1 << int(b)
            out.add(x)
    return sorted(out)


@pytest.mark.parametrize("split, at_once", [(1 << 17, 1 << 17), (40, 1 << 17), (40, 10)])
def test_links(spark, split, at_once, monkeypatch):
    monkeypatch.setattr(simhash, "AT_ONCE", at_once)
    values = clouds()
    signed = [int(np.array([v], np.uint64).view(np.int64)[0]) for v in values]
    df = spark.createDataFrame([(v,) for v in signed], "fp bigint")
    found = {r.node: r.root for r in connected_components(simhash.links(df, split_above=split)).collect()}
    want = brute(values, 4)
    groups = {}
    for v, r in zip(signed, want):
        groups.setdefault(r, set()).add(v)
    got = {}
    for v in signed:
        got.setdefault(found.get(v, v), set()).add(v)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, got.values()))


@pytest.mark.parametrize("bits, width", [(64, 13), (51, 10), (41, 8), (3, 0)])
def test_rotations(spark, bits, width):
    """Each block in turn goes to the path; the bits left keep their order."""
    value = int(np.random.default_rng(bits).integers(0, 2**63)) * 2 + 1 >> 64 - bits << 64 - bits
    signed = value - 2**64 if value >= 2**63 else value
    rows = simhash.rotations(spark.createDataFrame([("p", bits, signed, 7)], "path string, bits int, rest bigint, fp bigint"), 4).collect()
    text = f"{value >> 64 - bits:0{bits}b}"
    for k, r in enumerate(sorted(rows, key=lambda r: r.path)):
        a, z = bits * k // 5, bits * (k + 1) // 5
        rest = text[z:] + text[:a]
        assert r.path == f"p/{k}:{int(text[a:z] or '0', 2):X}" and r.bits == len(rest) and r.fp == 7
        assert (r.rest % 2**64) == int(rest, 2) << 64 - len(rest)


def test_edge_cases(spark):
    rows = [(5, "a b c d e"), (2, "A  b c\nd e"), (None, "a b c d e"), (9, None), (8, ""), (7, "q" * 1000), (7, "q" * 1000), (None, "z y")]
    df = spark.createDataFrame([(*r, "x", "y") for r in rows], "doc_id bigint, text string, fp string, Component_ID string")
    got = sorted(((r.doc_id, r.component_id) for r in simhash.near_duplicates(df).collect()), key=str)
    assert got == sorted([(5, 2), (2, 2), (None, 2), (9, 8), (8, 8), (7, 7), (7, 7), (None, None)], key=str)
    kept = simhash.keep_one(spark, df, "")
    assert kept.columns == df.columns
    assert sorted((r.doc_id for r in kept.collect()), key=str) == [2, 7, 8, None]
    assert simhash.near_duplicates(df.limit(0)).count() == 0


@pytest.mark.parametrize("crowded", [64, 0])
def test_stage_is_brute_force_jaccard(spark, monkeypatch, crowded):
    """Near copies far apart in bits go, chains count, a pair below 0.8 stays."""
    monkeypatch.setattr(simhash, "CROWDED", crowded)
    rng = np.random.default_rng(5)
    texts = []
    for _ in range(12):
        words = [f"w{x}" for x in rng.integers(0, 5000, int(rng.integers(30, 400)))]
        for edits in (0, 0, 1, 2, 3, 5, 9, 20):
            own = list(words)
            for at in rng.integers(0, len(own), edits):
                own[at] = f"new{rng.integers(1000)}"
            words = own if edits == 2 else words
            texts.append(" ".join(own))
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in map(str.split, texts)]
    root, far = list(range(len(texts))), 0
    for i in range(len(texts)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                far += (simhash.fingerprint(texts[i]) ^ simhash.fingerprint(texts[j])).bit_count() > 4
                old, new = max(root[i], root[j]), min(root[i], root[j])
                root = [new if r == old else r for r in root]
    assert far > 20
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    assert sorted(r.doc_id for r in simhash.keep_one(spark, df, "").collect()) == sorted(set(root))


def test_bands_and_signatures_follow_the_jaccard_index():
    """Shares of equal bands and signature bytes, over pairs of random sets at an index of 0.8 and of 0.5."""
    rng = np.random.default_rng(9)
    for index, size in ((0.8, 900), (0.5, 600)):
        equal, agree = [], []
        for _ in range(60):
            x = rng.integers(0, 2**63, 1000, dtype=np.uint64)
            both = int(round(2 * size * index / (1 + index)))
            (a, sa), (z, sz) = (simhash.bands(np.unique(s)) for s in (x[:size], np.r_[x[:both], rng.integers(0, 2**63, size - both, dtype=np.uint64)]))
            equal.append(np.mean([p == q for p, q in zip(a, z)]))
            agree.append(np.mean(np.frombuffer(sa, np.uint8) == np.frombuffer(sz, np.uint8)))
        assert abs(np.mean(equal) - index**simhash.BAND_ROWS) < 0.03 and abs(np.mean(agree) - index) < 0.03
        assert index < 0.8 or min(agree) > simhash.ALIKE_AT


def below_the_rule(n, rng):
    """Texts of one template with six own edits each, at 0.74 of each other; every tenth is a near copy of the one before."""
    template = [f"w{x}" for x in range(400)]
    texts = []
    for k in range(n):
        own = list(texts[-1].split()) if k % 10 == 9 else list(template)
        for at in 5 * rng.choice(80, 1 if k % 10 == 9 else 6, replace=False):
            own[at] = f"own{k}"
        texts.append(" ".join(own))
    return texts


def jaccard_links(texts):
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in map(str.split, texts)]
    return {(i, j) for i in range(len(texts)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])}


def roots_of(n, links):
    root = list(range(n))
    for i, j in links:
        old, new = max(root[i], root[j]), min(root[i], root[j])
        root = [new if r == old else r for r in root]
    return root


@pytest.mark.parametrize("crowded, bucket", [(512, 1 << 13), (50, 40)])
def test_texts_below_the_rule_make_no_rows_by_pairs(spark, monkeypatch, crowded, bucket):
    """300 texts with 45,000 pairs that look alike: no frame of the stage has more rows than the bands of all texts."""
    monkeypatch.setattr(simhash, "CROWDED", crowded)
    monkeypatch.setattr(simhash, "BUCKET", bucket, raising=False)
    write, rows = simhash.materialize, []
    monkeypatch.setattr(simhash, "materialize", lambda df: (rows.append((out := write(df)).count()), out)[1])
    texts = below_the_rule(300, np.random.default_rng(8))
    want = roots_of(len(texts), jaccard_links(texts))
    assert 200 < len(set(want)) < 290
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    assert sorted(r.doc_id for r in simhash.keep_one(spark, df, "").collect()) == sorted(set(want))
    assert max(rows) <= simhash.BANDS * len(texts)


def test_copies_within_a_cell():
    """Of one block all pairs, of two only those across; what a root links is not said again."""
    texts = below_the_rule(60, np.random.default_rng(4))
    links = jaccard_links(texts)
    sets = [np.unique(simhash.shingles(t, 5)) for t in texts]
    sig = np.array([np.frombuffer(simhash.bands(s)[1], np.uint8) for s in sets])
    node, one = np.arange(len(texts)), np.full(len(texts), 2)
    found = simhash.copies_within(node, node, one, sig, sets)
    assert len(found) < len(texts) and roots_of(len(texts), found) == roots_of(len(texts), links)
    two = node % 2
    across = {(i, j) for i, j in links if two[i] != two[j]}
    assert across and roots_of(len(texts), simhash.copies_within(node, node, two, sig, sets)) == roots_of(len(texts), across)
    assert simhash.copies_within(node, np.array(roots_of(len(texts), links)), one, sig, sets) == []


@pytest.mark.parametrize("blocks", [1, 4])
def test_every_two_nodes_of_a_group_meet_in_one_cell(spark, blocks):
    rows = simhash._dealt(spark.range(30).selectExpr("id % 2 AS g", "id AS node", f"bigint({blocks}) AS blocks"), F.col("blocks"), "g").collect()
    met = [(a.node, b.node) for a in rows for b in rows if a.node < b.node and (a.g, a.i, a.j) == (b.g, b.i, b.j) and (a.side == 2 or a.side != b.side)]
    assert sorted(met) == [(a, b) for a in range(30) for b in range(a + 1, 30) if a % 2 == b % 2]
