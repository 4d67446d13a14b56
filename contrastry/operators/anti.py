"""Complement of a contrast: test rows that no explanation covers, and those that one does."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .contrast import contrast


def _by_mask(explanations: DataFrame, on: Sequence[str]) -> list[tuple[list[str], DataFrame]]:
    masks = sorted(r.mask for r in explanations.select("mask").distinct().collect())  # at most one for each column subset
    return [([c for i, c in enumerate(on) if m >> i & 1], explanations.filter(F.col("mask") == m)) for m in masks]


def _matches(part: DataFrame, cols: list[str]):
    side = part.select(*[F.col(c).alias(f"x_{c}") for c in cols])
    same = F.lit(True)
    for c in cols:
        same = same & F.col(c).eqNullSafe(F.col(f"x_{c}"))
    return side, same


def uncovered(test: DataFrame, explanations: DataFrame, on: Sequence[str], mode: str = "coverage") -> DataFrame:
    """Rows of test (all columns, duplicates kept) that match no explanation: an equi anti-join for each column subset.

    mode "tuple" compares whole projected tuples, so only explanations over all ON columns remove rows.
    """
    rows = test
    for cols, part in _by_mask(explanations, on):
        if mode == "tuple" and len(cols) < len(on):
            continue
        rows = rows.join(*_matches(part, cols), "left_anti")
    return rows


def covered(test: DataFrame, explanations: DataFrame, on: Sequence[str]) -> DataFrame:
    """Rows of test that match an explanation."""
    rows, flags = test, F.lit(False)
    for k, (cols, part) in enumerate(_by_mask(explanations, on)):
        side, same = _matches(part, cols)
        rows = rows.join(side.distinct().withColumn(f"x_hit{k}", F.lit(True)), same, "left").drop(*[f"x_{c}" for c in cols])
        flags = flags | F.coalesce(F.col(f"x_hit{k}"), F.lit(False))
    return rows.filter(flags).select(*test.columns)


def anti_contrast(test: DataFrame, control: DataFrame, on: Sequence[str], compare_by, mode: str = "coverage", **rest) -> DataFrame:
    """Test rows that no explanation of the contrast covers."""
    return uncovered(test, contrast(test, control, on, compare_by, **rest), on, mode)
