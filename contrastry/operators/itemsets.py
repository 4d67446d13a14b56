"""Frequent item sets as a contrast with an empty control."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import support
from ..spec import PhysicalOptions
from .anti import _by_mask
from .contrast import contrast_by


def frequent_itemsets(df: DataFrame, on: Sequence[str], min_support: float, max_order: int = 3, options: PhysicalOptions | None = None) -> DataFrame:
    """Sets of column values in at least a share of the rows: ON columns, ord, mask, test_count, support."""
    return contrast_by(df, F.lit(True), on, [support() >= min_support], max_order, False, options).drop("control_count")


def maximal_itemsets(df: DataFrame, on: Sequence[str], min_support: float, max_order: int = 3) -> DataFrame:
    """Frequent sets without a frequent superset of up to max_order values."""
    found = frequent_itemsets(df, on, min_support, max_order)
    parts = _by_mask(found, on)
    rows = found
    for cols, bigger in parts:
        for less, _ in parts:
            if set(less) < set(cols) and len(less) == len(cols) - 1:
                mask = sum(1 << i for i, c in enumerate(on) if c in less)
                side = bigger.select(*[F.col(c).alias(f"x_{c}") for c in less])
                same = F.col("mask") == mask
                for c in less:
                    same = same & (F.col(c) == F.col(f"x_{c}"))
                rows = rows.join(side, same, "left_anti")
    return rows
