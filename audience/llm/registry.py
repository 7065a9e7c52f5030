"""Queries and DuckDB SQL of the training-data operators."""

import corpus_pipeline
from audience.llm import ann, bpe, decontaminate, html_text, packing, pii, quality, simhash, token_counts, warc

QUERIES = {
    "op1_quality_classifier": quality.op1_quality_classifier,
    "op2_bpe_encoding_decoding": bpe.op2_bpe_encoding_decoding,
    "op3_simhash_near_dedup": simhash.op3_simhash_near_dedup,
    "op4_pii_surrogates": pii.op4_pii_surrogates,
    "op5_packed_token_ids": packing.op5_packed_token_ids,
    "op6_warc_revisits": warc.op6_warc_revisits,
    "op7_benchmark_decontamination": decontaminate.op7_benchmark_decontamination,
    "op8_learned_partitions": ann.op8_learned_partitions,
    "op9_token_counts": token_counts.op9_token_counts,
    "op10_html_extraction": html_text.op10_html_extraction,
    "pipeline": corpus_pipeline.run,
}

#: What the other operators do (a learned model, a tokenizer, a fixpoint, keyed surrogates, packing, a DOM) is
#: beyond SQL; tests/llm/ has a brute-force version of each.
ORACLES: dict[str, str] = {
    "op6_warc_revisits": warc.OP6_SQL,
    "op7_benchmark_decontamination": decontaminate.OP7_SQL,
}
