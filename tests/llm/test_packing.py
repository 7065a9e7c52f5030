import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from audience.llm import packing
from audience.llm.common import scratch

PIECES = st.sampled_from(["the", " ", "  ", "\n", " \n", "\n ", "é", "漢", "12", "'s", "x" * 30, "!?", "\t", " ", "　"])


@settings(max_examples=150, deadline=None)
@given(st.lists(PIECES, max_size=40))
def test_encoder_equals_library(pieces):
    own, text = packing.encoder(None), "".join(pieces)
    assert np.frombuffer(own(text), "<u2").tolist() == own.library.encode_ordinary(text)


def plain_best_fit(sizes, capacity):
    rows = []
    for k in sorted(range(len(sizes)), key=lambda k: (-sizes[k], k)):
        fits = [r for r in rows if sum(sizes[i] for i in r) + sizes[k] <= capacity]
        if fits:
            max(fits, key=lambda r: sum(sizes[i] for i in r)).append(k)
        else:
            rows.append([k])
    return rows


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(0, 16), max_size=60))
def test_best_fit(sizes):
    got, want = packing.best_fit(sizes, 16), plain_best_fit(sizes, 16)
    rooms = lambda rows: sorted(sum(sizes[i] for i in r) for r in rows)
    assert rooms(got) == rooms(want)
    assert sorted(i for r in got for i in r) == list(range(len(sizes)))
    assert all(sum(sizes[i] for i in r) <= 16 for r in got)


def test_lossless(spark, sf):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()] + [(None, "one"), (5, None), (5, ""), (5, "q " * 9000)]
    df = spark.createDataFrame([(*d, 1) for d in docs], "doc_id bigint, text string, Shard int")
    path = scratch(spark)
    packing.write_packed(packing.pack(df, capacity=256, shard_bytes=100_000), path)
    packed = spark.read.parquet(path)
    rows = packed.collect()
    assert packing.matrix(rows, 256).shape == (len(rows), 256)
    assert len({r.shard for r in rows}) > 3
    for r in rows:
        assert r.cu_seqlens[0] == 0 and r.cu_seqlens[-1] == r.n_tokens <= 256 and r.position_resets == r.cu_seqlens[:-1]
        p = packing.positions(r.cu_seqlens, 256)
        assert all(p[s] == 0 for s in r.position_resets)
    assert sum(r.n_tokens for r in rows) / (256 * len(rows)) > 0.9
    found = {}
    for r in packing.unpack(packed).collect():
        found.setdefault((r.doc_id, r.piece), []).append(bytes(r.ids))
    encode = packing.encoder(None)
    want = {}
    for doc, text in docs:
        ids = encode(text) + np.array([packing.END_ID], "<u2").tobytes()
        for k, at in enumerate(range(0, len(ids), 512)):
            want.setdefault((doc, k), []).append(ids[at : at + 512])
    assert {k: sorted(v) for k, v in found.items()} == {k: sorted(v) for k, v in want.items()}
    assert packing.pack(df.limit(0)).count() == 0
