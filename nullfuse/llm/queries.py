"""Queries of the training-data operators, by the names of the driver contract."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import oracles
from .best_fit_packing import op5_best_fit_packing
from .block_matrix_ann import op9_block_matrix_ann
from .lattice_lm import op6_lattice_lm
from .merge_dropout import op4_merge_dropout
from .quality_rules import op1_line_frequency
from .secret_scan import op2_secret_scan
from .simhash_pivots import op3_simhash_pivots
from .string_kernel_toxicity import op7_string_kernel_toxicity
from .token_counts import op8_token_counts
from .window_dedup import op10_window_dedup


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    import corpus_pipeline

    named = (
        op1_line_frequency, op2_secret_scan, op3_simhash_pivots, op4_merge_dropout, op5_best_fit_packing,
        op6_lattice_lm, op7_string_kernel_toxicity, op8_token_counts, op9_block_matrix_ann, op10_window_dedup,
    )
    return {**{f.__name__: f for f in named}, "pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    return dict(oracles.SQL)
