import hashlib

import numpy as np
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from audience.llm import bpe, decontaminate, pii, quality
from tests.llm import plain


def test_stages_against_plain_ones(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = quality.fit(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    scores = model.score([t for _, t in rows])
    rows = [r for r, s in zip(rows, scores) if s >= quality.KEEP_AT]
    rows = plain.near_copies(sorted(rows))
    windows = {}
    for b in spark.read.parquet(f"{sf}/benchmark.parquet").collect():
        w = decontaminate.words(b.text)
        for i in range(max(1, len(w) - 9) if w else 0):
            windows[tuple(w[i : i + 10])] = 1
    lengths = {len(w) for w in windows}

    def clean(text):
        w = decontaminate.words(text)
        return not any(tuple(w[i : i + n]) in windows for n in lengths for i in range(len(w) - n + 1))

    rows = [r for r in rows if clean(r[1])]
    own, library = pii.Surrogates(), Tokenizer.from_file(bpe.default_vocabulary())
    again, _ = plain.redrawn([t for _, t in rows], own)
    want = []
    for i, t in rows:
        ids = library.encode(pii.rewrite(t, own, again)[0] or "", add_special_tokens=False).ids
        want.append((i, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), ids))
    got = sorted((r.doc_id, r.n_tokens, r.ids_sha256, r.ids) for r in corpus_pipeline.run(spark, sf).collect())
    assert got == sorted(want) and 0 < len(got) < docs.count()


@pytest.mark.parametrize("empty", [True, False])
def test_stages_keep_columns(spark, sf, empty):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(0 if empty else 5)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert [(f.name, f.dataType) for f in out.schema] == [(f.name, f.dataType) for f in docs.schema]
        assert out.count() <= docs.count()
