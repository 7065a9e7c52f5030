from hypothesis import given, settings
from hypothesis import strategies as st

from audience.llm import token_counts as tc


def plain(model, word):
    """The best split of one word, by itself."""
    word = tc.SPACE + word
    best = [(0.0, 0)]
    for end in range(1, len(word) + 1):
        can = []
        for start in range(max(0, end - 40), end):
            if (s := model.scores.get(word[start:end])) is not None:
                can.append((best[start][0] + s, -best[start][1] - 1))
        c = word[end - 1]
        if c not in model.scores:
            size = len(c.encode())
            can.append((best[end - 1][0] + size * model.byte_score, -best[end - 1][1] - size))
        score, n = max(can)
        best.append((score, -n))
    return best[-1][1]


def test_documents(spark, sf):
    model = tc.unigram(None)
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    known = {}
    got = {r.doc_id: (r.n_tokens, r.n_pretokens) for r in tc.op9_token_counts(spark, sf).collect()}
    for r in docs:
        words = r.text.split()
        for w in words:
            if w not in known:
                known[w] = plain(model, w)
        assert got[r.doc_id] == (sum(known[w] for w in words), len(words))


@settings(max_examples=100, deadline=None)
@given(st.lists(st.text(alphabet="theaionX漢é👍1.", min_size=1, max_size=12), max_size=30))
def test_shared_prefixes(words):
    model = tc.Unigram.__new__(tc.Unigram)
    model.__dict__.update(tc.unigram(None).__dict__)
    model.counts = tc.TwoGenerations(8)
    for _ in range(2):
        assert model.count([" ".join(words), None]) == [(sum(plain(model, w) for w in words), len(words)), (0, 0)]


def test_rows(spark):
    df = spark.createDataFrame([(1, "a b a", 1), (1, "a b a", 1), (None, None, None), (2, " \n", 1), (3, "x" * 50000, 1)], "doc_id bigint, text string, N_TOKENS int")
    rows = tc.token_counts(df).collect()
    assert sorted(((r.doc_id, r.n_pretokens) for r in rows), key=str) == sorted([(1, 3), (1, 3), (None, 0), (2, 0), (3, 1)], key=str)
    assert tc.token_counts(df.limit(0)).count() == 0
