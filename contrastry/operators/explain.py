"""Ranked explanations by influence or intervention, and a test of what a metric claims about pruning."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import influence, intervention, support
from ..sources.shared import settled
from ..spec import Clause, Metric, PhysicalOptions
from .contrast import SIDE, contrast_by


def explain_influence(df: DataFrame, is_outlier: Column, on: Sequence[str], column: str | None = None, agg: str = "sum", weight: float = 0.5, form: str = "as_defined", min_support: float = 0.01, max_order: int = 3, top: int | None = None) -> DataFrame:
    """Explanations of marked outliers by influence, highest first; top keeps so many."""
    metric = influence(column, weight, form, agg)
    found = contrast_by(df, is_outlier, on, [metric >= float("-inf"), support() >= min_support], max_order, False, rank_by="influence")
    return found if top is None else found.limit(top)


def explain_intervention(query: DataFrame, other: DataFrame, on: Sequence[str], column: str | None = None, agg: str = "sum", other_column: str | None = None, other_agg: str | None = None, min_support: float = 0.0, max_order: int = 3, top: int | None = None) -> DataFrame:
    """Explanations by the ratio of two aggregate queries after the matching rows are taken away from both, highest first.

    The queries run over relations of their own with aggregates of their own (agg of column; other_agg of other_column): both are
    counted in one pass over their union.
    """
    value = lambda c: F.lit(1.0) if c is None else F.col(c).cast("double")
    side = lambda rows, c, flag: rows.select(*on, value(c).alias("measure"), F.lit(flag).alias(SIDE))
    both = side(query, column, True).unionByName(side(other, other_column if other_column is not None else column, False))
    metric = intervention("measure", "count" if column is None else agg, other_agg)
    clauses: list[Clause] = [metric >= float("-inf")]
    if min_support:
        clauses.append(support() >= min_support)
    found = contrast_by(both, F.col(SIDE), on, clauses, max_order, False, rank_by="intervention")
    return found if top is None else found.limit(top)


def check_antimonotone(metric: Metric, threshold: float, df: DataFrame, is_test: Column, on: Sequence[str], max_order: int = 3) -> DataFrame:
    """Explanations on df that reach the threshold though part of them does not: without any row the claim holds on these rows.

    Returns the ON columns, mask, the score and the mask and score of the part. Every explanation is counted, so df should be a sample.
    """
    free = Metric(metric.name, metric.aggs, lambda v: F.coalesce(metric.h(v), F.lit(float("-inf"))), bitmap_ok=False)
    every = contrast_by(df, is_test, on, [free >= float("-inf")], max_order, False, PhysicalOptions(prune_items=False))
    every, _ = settled(every.filter("test_count > 0 or control_count > 0"), "every-explanation")
    out = None
    for n in range(2, min(max_order, len(on)) + 1):
        for cols in combinations(range(len(on)), n):
            for gone in cols:
                part = [i for i in cols if i != gone]
                mask, less = sum(1 << i for i in cols), sum(1 << i for i in part)
                low = every.filter((F.col("mask") == less) & (F.col(metric.name) < threshold)).select(*[F.col(on[i]).alias(f"part_{i}") for i in part], F.col("mask").alias("part_mask"), F.col(metric.name).alias("part_score"))
                same = F.lit(True)
                for i in part:
                    same = same & F.col(on[i]).eqNullSafe(F.col(f"part_{i}"))
                hit = every.filter((F.col("mask") == mask) & (F.col(metric.name) >= threshold)).join(low, same).select(*on, "mask", F.col(metric.name).alias("score"), "part_mask", "part_score")
                out = hit if out is None else out.unionByName(hit)
    return out if out is not None else every.select(*on, "mask", F.col(metric.name).alias("score"), F.col("mask").alias("part_mask"), F.col(metric.name).alias("part_score")).limit(0)
