"""The registered queries of this package and their SQL, where SQL can say the same."""

from __future__ import annotations

from . import bpe, ensemble, leaks, lines, near, repeats, rules, sharding, toxicity, urls


def queries() -> dict:
    return {
        "op1_quality": ensemble.quality,
        "op2_line_dedup": lines.line_dedup,
        "op3_quality_rules": rules.quality_rules,
        "op4_decontamination": leaks.decontamination,
        "op5_bpe": bpe.bpe_round_trip,
        "op6_url_filters": urls.url_filter,
        "op7_suffix_dedup": repeats.suffix_dedup,
        "op8_toxicity": toxicity.toxicity,
        "op9_near_dedup": near.near_dedup,
        "op10_sharding": sharding.sharding,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_line_dedup": lines.oracle(), "op3_quality_rules": rules.oracle(), "op6_url_filters": urls.oracle(), "op7_suffix_dedup": repeats.oracle(), "op9_near_dedup": near.oracle()}
