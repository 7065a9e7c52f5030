"""A training corpus from `documents`: STAGES in order, each written and read again as the next one's docs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from audience.llm import bpe, decontaminate, pii, quality, simhash
from audience.llm.common import materialize, table

#: (name, function of (spark, docs, sf_dir)); all but the last return the columns of docs.
STAGES = [
    ("quality classifier", quality.keep_good),
    ("SimHash near-dedup", simhash.keep_one),
    ("benchmark decontamination", decontaminate.clean),
    ("PII", pii.replace_stage),
    ("BPE encoding and decoding", bpe.encode_stage),
]

#: A learned model, a fixpoint, keyed surrogates and a tokenizer are beyond SQL; see tests/llm/test_pipeline.py.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole of documents; the rows of the last."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
