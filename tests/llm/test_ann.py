import numpy as np
import pytest

from audience.llm import ann


def exact(rows, top=20):
    ids, x = [i for i, _ in rows], np.array([v for _, v in rows], np.float64)
    out = {}
    for a, i in enumerate(ids):
        if i % 20 == 0:
            scores = (x * x[a]).sum(axis=1).tolist()
            best = sorted((-s, j) for b, (j, s) in enumerate(zip(ids, scores)) if b != a)[:top]
            out.setdefault(i, []).append([(j, -s) for s, j in best])
    return out


def test_few_parts_are_visited_where_there_are_clusters(spark):
    x = np.array([r.embedding for r in clustered(spark, 4000).collect()])
    index = ann.Partitions(x, 32)
    assert index.parts == 32 and index.probes <= 8
    assert [ann.parts_for(n) for n in (0, 1, 2000, 50_000, 10**6, 10**8, 10**12)] == [1, 1, 8, 32, 128, 2048, 4096]


def clustered(spark, n=12_000, clusters=40):
    rng = np.random.default_rng(1)
    centre = rng.standard_normal((clusters, 24))
    x = centre[rng.integers(clusters, size=n)] * 3 + rng.standard_normal((n, 24))
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x / np.linalg.norm(x, axis=1, keepdims=True))], "vec_id bigint, embedding array<double>")


@pytest.mark.parametrize("scale, sample, parts", [("sf0.001", None, None), ("sf0.1", None, None), ("sf0.1", 500, 8), ("clustered", 2000, 32)])
def test_recall(spark, scale, sample, parts):
    """Against brute force, also where three rows of four and more aren't in the sample."""
    df = clustered(spark) if scale == "clustered" else spark.read.parquet(f"/root/testdata/{scale}/embeddings.parquet")
    want = exact([(r.vec_id, r.embedding) for r in df.collect()])
    got = {}
    for r in ann.search(df, sample=sample, parts=parts).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    assert got.keys() == want.keys()
    hits = 0
    for i, found in got.items():
        found.sort()
        assert [f[0] for f in found] == list(range(1, 21))
        assert [(-f[2], f[1]) for f in found] == sorted((-f[2], f[1]) for f in found)
        hits += len({f[1] for f in found} & {j for j, _ in want[i][0]})
    assert hits / (20 * len(want)) >= 0.9


def test_ties_cells_and_odd_rows(spark, monkeypatch):
    monkeypatch.setattr(ann, "CELL_ROWS", 16)
    monkeypatch.setattr(ann, "CELL_QUERIES", 2)
    good = [(i, [1.0, 0.5]) for i in range(90)] + [(i, [float(i % 7), 1.0]) for i in range(90, 130)] + [(40, [1.0, 0.5])]
    odd = [(140, None), (160, [0.0, 0.0]), (180, [float("nan"), 1.0]), (200, [None, 1.0]), (None, [1.0, 1.0]), (220, [1.0]), (240, []), (260, [float("inf"), 1.0])]
    df = spark.createDataFrame([(*r, "x", 7) for r in good + odd], "vec_id bigint, embedding array<float>, part string, v int")
    got = {}
    for r in sorted(ann.search(df).collect(), key=lambda r: (r.query_id, r["rank"])):
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    want = exact(good)
    assert got.keys() == want.keys()
    for i, lists in want.items():
        assert sorted(x for x in got[i]) == sorted(x for one in lists for x in one)
    assert ann.search(df.limit(0)).count() == 0
    few = ann.search(df.limit(3)).collect()
    assert [(r.query_id, r["rank"], r.vec_id) for r in sorted(few, key=lambda r: r["rank"])] == [(0, 1, 1), (0, 2, 2)]


def test_balanced():
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.standard_normal((100, 8)) + 6 * rng.standard_normal(8) for _ in range(8)])
    part = ann.balanced_parts(ann.neighbour_graph(x), 8)
    assert set(np.bincount(part)) == {100}
