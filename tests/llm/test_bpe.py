import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from audience.llm import bpe, common, quality, simhash


@pytest.fixture(scope="module")
def plain():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(bpe.default_vocabulary())


def expected(plain, text):
    ids = plain.encode(text or "", add_special_tokens=False).ids
    return np.array(ids, "<u4").tobytes(), plain.decode(ids, skip_special_tokens=False).encode()


PIECES = st.sampled_from(["the", "Über", "don't", " ", "\n", "  ", "\t", "12", "é", "é", "<|endoftext|>", "<|startof", "text|>", " ", "　", "Σ", "İ", "漢字", "!!", "$$$", "'s", "x" * 40, "\x1c", "\x85", "👍", "​", "\x0b", "ﬁ"])


@settings(max_examples=150, deadline=None)
@given(st.lists(PIECES, max_size=60))
def test_equals_library(plain, pieces):
    text = "".join(pieces)
    own = bpe.codec(None)
    was, bpe.CHUNK_BITS = bpe.CHUNK_BITS, 3
    try:
        cut_points = bpe.cut_points
        bpe.cut_points = lambda d: cut_points(d, 3)
        got = own.encode_batch([text.encode()])[0]
        assert (got, own.decode(got)) == expected(plain, text)
    finally:
        bpe.CHUNK_BITS, bpe.cut_points = was, cut_points


def test_batches_share_chunks(plain):
    rng = random.Random(1)
    shared = " ".join("".join(rng.choice(["ti", "on", "the", "é", "an"]) for _ in range(3)) for _ in range(3000))
    texts = [f"{i} begin {shared} end{i}" for i in range(5)] + [None, "", shared[7:], "a" * 30000, "\n" * 9000]
    own = bpe.Codec(bpe.default_vocabulary())
    got = own.encode_batch([t.encode() if t is not None else None for t in texts])
    assert [(i, own.decode(i)) for i in got] == [expected(plain, t) for t in texts]
    chunks = {c for t in texts[:5] for c in (lambda p: [t.encode()[a:z] for a, z in zip([0, *p], p)])(bpe.cut_points(t.encode()))}
    assert len(chunks) < 0.5 * sum(len(bpe.cut_points(t.encode())) for t in texts[:5])
    assert own.encode_batch([t.encode() if t is not None else None for t in texts]) == got


def test_joins_that_disagree_are_widened(plain):
    """With a check that never holds at one word, wider windows still end with the library's ids."""

    class Doubtful(bpe.Codec):
        def settle(self, joins):
            return [None] * len(joins)

    own = Doubtful(bpe.default_vocabulary())
    texts = [" ".join(f"Word{k} don't, {k}!" for k in range(n)) for n in (1, 5, 300, 3000)] + ["", "x" * 9000]
    got = own.encode_batch([t.encode() for t in texts])
    assert [(i, own.decode(i)) for i in got] == [expected(plain, t) for t in texts]
    assert len(bpe.cut_points(texts[3].encode())) > 5
    broken = bpe.Codec(bpe.default_vocabulary())
    right = broken.by_library
    broken.by_library = lambda ts: [i if t.count(b" ") > 40 else i + b"\0\0\0\0" for t, i in zip(ts, right(ts))]
    assert broken.widen(texts[2].encode()) == right([texts[2].encode()])[0]


def test_rows(spark, sf, plain):
    rows = [(1, "A b", "x"), (1, "A b", "x"), (None, None, None), (4, "", "y")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, ids string")
    got = sorted(((r.doc_id, r.n_tokens, r.ids_sha256, r.ids) for r in bpe.encode(df).collect()), key=str)
    sha = lambda t: hashlib.sha256(expected(plain, t)[0]).hexdigest()
    ids = plain.encode("a b").ids
    assert got == sorted([(1, 2, sha("A b"), ids), (1, 2, sha("A b"), ids), (None, 0, sha(""), []), (4, 0, sha(""), [])], key=str)
    back = bpe.decode(bpe.encode(df)).select("decoded").collect()
    assert sorted(r[0] for r in back) == ["", "", "a</w> b</w>", "a</w> b</w>"]
    assert bpe.encode(df.limit(0)).count() == 0


def test_documents(spark, sf, plain):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in bpe.op2_bpe_encoding_decoding(spark, sf).collect():
        ids, text = expected(plain, docs[r.doc_id])
        assert (r.n_tokens, r.ids_sha256, r.decoded_sha256) == (len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(text).hexdigest())


def test_words_of_one_batch_are_not_kept(plain):
    """A worker keeps a word from its second batch on, and none that is put together from a word and signs."""
    own = bpe.Codec(bpe.default_vocabulary())
    batches = [["the once0 often, end"], ["the once1 often, end"], ["the once2 often, end"]]
    for texts in batches:
        got = own.encode_batch([t.encode() for t in texts])
        assert [(i, own.decode(i)) for i in got] == [expected(plain, t) for t in texts]
        assert not own.now
    kept = {*own.words, *own.words.old}
    assert {b"the", b"often", b"end"} <= kept and not kept & {b"once0", b"once1", b"once2", b"often,"}


def test_marks_are_cleared(plain, monkeypatch):
    monkeypatch.setattr(bpe, "MARKS", 16)
    own = bpe.Codec(bpe.default_vocabulary())
    for k in range(30):
        text = " ".join(f"a{j} b{j}," for j in range(k, k + 20))
        assert own.encode_batch([text.encode()])[0] == expected(plain, text)[0]
        assert own.marked <= 8 and sum(own.marks) == own.marked


def test_a_worker_lets_go_of_what_other_operators_keep():
    """Tasks of the pipeline's stages follow each other in one process."""
    texts = pa.record_batch([pa.array([1]), pa.array(["Some words, to be kept"])], names=["doc_id", "text"])
    binary = pa.record_batch([texts.column(0), texts.column(1).cast(pa.binary())], names=["doc_id", "text"])
    quality._let_go()
    list(quality._Features()([texts]))
    list(quality._Features()([texts]))
    assert len(quality._terms) == 5
    list(bpe._Encode(None, True, False)([binary]))
    own = bpe.codec(None)
    assert not len(quality._terms) and bpe.codec.cache_info().currsize == 1
    list(bpe._Encode(None, True, False)([binary]))
    assert bpe.codec(None) is own
    list(simhash._sketches([texts]))
    assert not bpe.codec.cache_info().currsize and not common._kept
