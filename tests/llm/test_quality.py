import zlib

import numpy as np

from audience.llm import quality


def test_held_out_accuracy(spark, sf):
    labels = {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}
    rows = quality.op1_quality_classifier(spark, "/root/testdata/sf0.01").collect()
    assert len(rows) == 1000 and all(0 <= r.score <= 1 for r in rows)
    held = [r for r in rows if r.held_out and r.doc_id in labels]
    assert all((zlib.crc32(str(r.doc_id).encode()) % 5 == 0) == r.held_out for r in rows)
    right = np.mean([r.predicted == labels[r.doc_id] for r in held])
    assert right >= 0.95
    good = [r.score for r in held if labels[r.doc_id] == 1]
    bad = [r.score for r in held if labels[r.doc_id] == 0]
    assert np.mean([g > b for g in good for b in bad]) > 0.97


def test_vote_is_brute_force():
    texts = ["a good quiet line of words", "BAD!! BAD!! LINE!!", "another good line here", "x | y | z | w", "", None]
    model = quality.decompose(quality.features(texts[:4]), np.array([1.0, 0, 1, 0]), 3)
    v = model.fold(quality.features(texts))
    for k, got in enumerate(model.score(texts)):
        sims = [max(0.0, float(v[k] @ u)) for u in model.vectors]
        w = [s**quality.SHARPNESS for s in sims]
        want = sum(a * b for a, b in zip(w, model.labels)) / sum(w) if sum(w) else 0.5
        assert abs(got - want) < 1e-5


def test_edge_cases(spark):
    docs = spark.createDataFrame([(i, t, "q", 0.5) for i, t in [(1, "fine words here"), (1, "fine words here"), (None, None), (3, ""), (4, "w " * 200000)]], "doc_id bigint, text string, Score string, label double")
    labels = spark.createDataFrame([(1, 1), (1, 0), (3, None), (4, 0), (None, 1)], "doc_id bigint, quality int")
    model = quality.fit(docs, labels)
    got = quality.score(docs, model)
    assert got.count() == 5 and got.columns[-1] == "_score"
    assert quality.score(docs.limit(0), model).count() == 0
    empty = quality.fit(docs, labels.limit(0))
    assert {r._score for r in quality.score(docs, empty).collect()} == {1.0}


def test_repeats_count_wherever_they_stand():
    junk, clean = ["junk"] * 800, [f"w{k}" for k in range(400)]
    share = lambda words: quality.features([" ".join(words)])[0][2][-1]
    assert abs(share(junk + clean) - (1 - 402 / 1200)) < 1e-5
    assert abs(share(junk + clean) - share(clean + junk)) < 1e-5
    assert abs(share(clean + ["w0"]) - 0) < 1e-5 and abs(share(["a", "b", "a"]) - 1 / 3) < 1e-5


def test_no_vote_on_oneself():
    """A labelled text is scored as if it weren't in the sample: by the other one here, whose label is the opposite."""
    texts = ["a good quiet line of words", "a good quiet line of other words"]
    digests = np.array([quality.digest(t) for t in texts])
    model = quality.decompose(quality.features(texts), np.array([1.0, 0.0]), 2, digests)
    assert model.score(texts).tolist() == [0.0, 1.0]
    assert 0 < model.score(["a good quiet line of more words"])[0] < 1


def test_ties_go_to_the_first():
    sims = np.array([[0.5, 0.9, 0.5, 0.5, 0.1], [0.1, 0.2, 0.3, 0.4, 0.5]], np.float32)
    assert [sorted(x) for x in quality.nearest(sims, 3).tolist()] == [[0, 1, 2], [2, 3, 4]]
