"""The corpus operators' queries and their SQL, for __spark_entry__.py."""

from __future__ import annotations

from meetpoint.llm import arcwarc, chunks, extract, jaccard, mixing, neighbours, pieces, pii, quality, tokens


def queries() -> dict:
    return {
        "op1_host_paths": extract.op1,
        "op2_subword_quality": quality.op2,
        "op3_disclosure_pii": pii.op3,
        "op4_chunked_media": chunks.op4,
        "op5_pivotal_mixing": mixing.op5,
        "op6_jaccard_metric_join": jaccard.op6,
        "op7_token_parquet": tokens.op7,
        "op8_nn_descent": neighbours.op8,
        "op9_viterbi_pieces": pieces.op9,
        "op10_arc_to_warc": arcwarc.op10,
    }


def oracle_sql() -> dict[str, str]:
    return {"op6_jaccard_metric_join": jaccard.OP6_SQL, "op8_nn_descent": neighbours.OP8_SQL, "op10_arc_to_warc": arcwarc.OP10_SQL}
