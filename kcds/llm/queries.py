"""Registered queries of the training-data operators and their SQL twins."""

from __future__ import annotations

import corpus_pipeline
from kcds.llm import bag_minhash, byte_bpe, exact_dedup, fair_mix, host_extract, pii, pitman_yor, repeated_bytes, robust_quality, warc


def queries() -> dict:
    return {
        "op1_exact_dedup": exact_dedup.op1_exact_dedup,
        "op2_robust_quality": robust_quality.op2_robust_quality,
        "op3_fair_mix": fair_mix.op3_fair_mix,
        "op4_bag_minhash": bag_minhash.op4_bag_minhash,
        "op5_warc": warc.op5_warc,
        "op6_repeated_bytes": repeated_bytes.op6_repeated_bytes,
        "op7_host_extract": host_extract.op7_host_extract,
        "op8_pitman_yor": pitman_yor.op8_pitman_yor,
        "op9_pii": pii.op9_pii,
        "pipeline": corpus_pipeline.run,
        "op10_byte_bpe": byte_bpe.op10_byte_bpe,
    }


def oracle_sql() -> dict[str, str]:
    pipeline = {"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {}
    return pipeline | {"op1_exact_dedup": exact_dedup.ORACLE, "op3_fair_mix": fair_mix.ORACLE, "op5_warc": warc.ORACLE}
