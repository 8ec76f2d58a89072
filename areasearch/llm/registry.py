"""Queries and SQL of this subpackage, by name."""

from __future__ import annotations

import corpus_pipeline

from . import exact_dedup, jaccard, langid, mixing, neighbours, packing, repeats, sharding, tokenfile, urlrules


def queries() -> dict:
    named = [
        packing.op1_packing,
        tokenfile.op2_token_file,
        langid.op3_language_id,
        mixing.op4_mixing,
        sharding.op5_sharding,
        jaccard.op6_jaccard_join,
        neighbours.op7_neighbours,
        urlrules.op8_url_rules,
        exact_dedup.op9_exact_dedup,
        repeats.op10_suffix_repeats,
    ]
    return {f.__name__: f for f in named} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict:
    return {
        "op4_mixing": mixing.OP4_SQL,
        "op5_sharding": sharding.OP5_SQL,
        "op6_jaccard_join": jaccard.OP6_SQL,
        "op9_exact_dedup": exact_dedup.OP9_SQL,
        "op10_suffix_repeats": repeats.OP10_SQL,
    }
