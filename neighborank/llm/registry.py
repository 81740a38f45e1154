"""Queries and SQL of the pipeline operators, for the driver's registry."""

from __future__ import annotations

from . import gif, languages, mixing, near_dedup, packing, quality, repeats, secrets, toxicity, warc_zip


def queries() -> dict:
    return {
        "op1_mixing": mixing.op1_mixing,
        "op2_near_dedup": near_dedup.op2_near_dedup,
        "op3_language": languages.op3_language,
        "op4_toxicity": toxicity.op4_toxicity,
        "op6_gif": gif.op6_gif,
        "op5_packing": packing.op5_packing,
        "op7_repeats": repeats.op7_repeats,
        "op8_secrets": secrets.op8_secrets,
        "op9_warc": warc_zip.op9_warc,
        "op10_quality": quality.op10_quality,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_mixing": mixing.ORACLE, "op8_secrets": secrets.ORACLE}
