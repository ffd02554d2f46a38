"""The queries of this subpackage, for ``__spark_entry__.py``."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import oracles
from .bpe import op5_batched_bpe
from .flac import op9_flac_columns
from .html_extract import op1_tree_scored_text
from .minhash_dedup import op3_odd_sketch_near_dedup
from .mixing import op6_low_discrepancy_mix
from .quality_classifier import op10_nb_support_vectors
from .quality_rules import op4_risk_controlled_rules
from .sharding import op2_bounded_ring_shards
from .suffix_dedup import op7_hash_suffix_dedup
from .toxicity import op8_ftrl_toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_tree_scored_text, op2_bounded_ring_shards, op3_odd_sketch_near_dedup, op4_risk_controlled_rules, op5_batched_bpe, op6_low_discrepancy_mix, op7_hash_suffix_dedup, op8_ftrl_toxicity, op9_flac_columns, op10_nb_support_vectors)}


def oracle_sql() -> dict[str, str]:
    return {"op4_risk_controlled_rules": oracles.rules_sql(), "op6_low_discrepancy_mix": oracles.MIX}
