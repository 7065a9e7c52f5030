import hashlib
import random
import re

from audience.llm import decontaminate as dc


def plain_words(text):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    return re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", low)


def plain(docs, items):
    out = []
    for doc, text in docs:
        w, hit, ids = plain_words(text), set(), set()
        for item, t in items:
            q = plain_words(t)
            k = min(10, len(q))
            for i in range(len(q) - k + 1 if q else 0):
                for j in range(len(w) - k + 1):
                    if w[j : j + k] == q[i : i + k]:
                        hit |= set(range(j, j + k))
                        ids.add(str(item))
        out.append((doc, len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def data():
    rng = random.Random(4)
    vocab = ["a", "B", "c1", "é", "d-e", "F", "g"]
    say = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    items = [(i, say(rng.choice([3, 9, 10, 11, 25]))) for i in range(12)] + [(12, ""), (13, None), (14, "..."), (2, say(12))]
    docs = [(d, say(rng.choice([0, 1, 40, 120]))) for d in range(60)]
    docs += [(100 + i, f"{say(5)} {t.upper()}!! {say(5)} {t}") for i, (_, t) in enumerate(items) if t]
    docs += [(None, items[0][1]), (None, None), (7, None), (100, docs[60][1]), (300, "x" * 5000)]
    return docs, items


def test_against_brute_force(spark, monkeypatch):
    docs, items = data()
    d = spark.createDataFrame([(*x, 1) for x in docs], "doc_id bigint, text string, row_key int")
    b = spark.createDataFrame(items, "item_id bigint, text string")
    assert sorted((tuple(r) for r in dc.contamination(d, b).collect()), key=str) == plain(docs, items)
    assert dc.contamination(d.limit(0), b).count() == 0
    assert all(not r.contaminated for r in dc.contamination(d, b.limit(0)).collect())
    monkeypatch.setattr(dc, "BLOCK_CHARS", 60)
    unique = [(i, t) for i, (_, t) in enumerate(docs)]
    d = spark.createDataFrame(unique, "doc_id bigint, text string")
    assert sorted((tuple(r) for r in dc.contamination(d, b).collect()), key=str) == plain(unique, items)


def test_small_segments_and_phrases(spark):
    docs = [(1, "the quick brown fox jumps"), (2, "quick the brown fox"), (3, "brown the quick"), (4, None)]
    d = spark.createDataFrame(docs, "doc_id bigint, text string")
    got = sorted(tuple(r) for r in dc.matches(d, "doc_id", ["quick brown fox", "the"]).collect())
    assert got == [(1, "quick brown fox", 1), (1, "the", 0), (2, "the", 1), (3, "the", 1)]
    near = {r.row_key for r in dc.matches(d, "doc_id", ["quick brown fox"], slop=1).collect()}
    assert near == {1, 2}


def test_segments_close(monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(dc, "SEGMENT_WORDS", 8)
    rows = pa.RecordBatch.from_pydict({"k": [1, 2, 3], "t": ["a b a", None, "b c"]})
    segments = [b.to_pylist()[0] for b in dc._Build(None, 2)([rows])]
    assert [s["keys"] for s in segments] == [[1, 2, 3]] or len(segments) > 1
    assert segments[0]["terms"][0] == b"a"
