"""The contrast operator: explanations that tell a test relation from a control relation."""

from __future__ import annotations

import warnings
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import FD, Clause, ContrastSpec, PhysicalOptions
from . import levelwise
from .encode import tag

SIDE = "is_test_side"


def bind(df: DataFrame, on: Sequence[str] | str, compare_by: Sequence[Clause], max_order: int, minimal: bool, options: PhysicalOptions | None, fds: Sequence[FD] | None, null_policy: str) -> ContrastSpec:
    """A checked spec; on="*" takes every column that no metric and no side uses."""
    if on == "*":
        used = " ".join(a.expr or "" for c in compare_by for a in c.metric.aggs)
        on = [c for c in df.columns if c != SIDE and c not in used.replace("(", " ").replace(")", " ").replace(",", " ").split()]
    spec = ContrastSpec(tuple(on), tuple(compare_by), max_order, minimal, tuple(fds or ()), null_policy, options or PhysicalOptions())
    if not spec.support:
        warnings.warn("no support clause: nothing bounds the number of explanations", stacklevel=3)
    if max_order > 3:
        warnings.warn("explanations of more than three attributes are costly and seldom useful", stacklevel=3)
    return spec


def _types(df: DataFrame, spec: ContrastSpec) -> list:
    have = {f.name.lower(): f.dataType for f in df.schema.fields}
    return [have[c.lower()] for c in spec.on]


def contrast_by(df: DataFrame, is_test: Column, on: Sequence[str] | str, compare_by: Sequence[Clause], max_order: int = 3, minimal: bool = True, options: PhysicalOptions | None = None, fds: Sequence[FD] | None = None, null_policy: str = "skip", rank_by: str | None = None) -> DataFrame:
    """Contrast of the rows of one relation that satisfy a predicate with the others; rows where it is unknown go.

    Returns the ON columns (null: any value), ord, mask (bit i: column i of ON is present), test_count,
    control_count and a double for each metric; sorted by a metric, best first, if rank_by names one.
    """
    sided = df.withColumn(SIDE, is_test)
    spec = bind(sided, on, compare_by, max_order, minimal, options, fds, null_policy)
    found = levelwise.mine(tag(sided, F.col(SIDE), spec), spec, _types(df, spec))
    if rank_by is None:
        return found
    lower = [c.op == "<=" for c in spec.compare_by if c.metric.name == rank_by]
    return found.orderBy(F.col(rank_by).asc() if lower and lower[0] else F.col(rank_by).desc(), "mask")


def together(test: DataFrame, control: DataFrame, columns: Sequence[str] | None = None) -> DataFrame:
    """Both relations as one, with the side; only columns they share, or the given ones."""
    both = [c for c in test.columns if c.lower() in {x.lower() for x in control.columns}]
    columns = list(columns) if columns is not None else both
    return test.select(*columns, F.lit(True).alias(SIDE)).unionByName(control.select(*columns, F.lit(False).alias(SIDE)))


def contrast(test: DataFrame, control: DataFrame, on: Sequence[str] | str, compare_by: Sequence[Clause], max_order: int = 3, minimal: bool = True, options: PhysicalOptions | None = None, fds: Sequence[FD] | None = None, null_policy: str = "skip", rank_by: str | None = None) -> DataFrame:
    """Contrast of two relations; see contrast_by for the result."""
    if on != "*":
        missing = [c for c in on for side in (test, control) if c.lower() not in {x.lower() for x in side.columns}]
        if missing:
            raise ValueError(f"ON columns {sorted(set(missing))} are not in both relations")
    sided = together(test, control)
    return contrast_by(sided, F.col(SIDE), on, compare_by, max_order, minimal, options, fds, null_policy, rank_by)


def contrast_filters(df: DataFrame, test: Column, control: Column, on: Sequence[str] | str, compare_by: Sequence[Clause], max_order: int = 3, minimal: bool = True, **rest) -> DataFrame:
    """Contrast of two filters of one relation in one scan; a row that satisfies both counts on both sides."""
    sides = F.array_compact(F.array(F.when(test, F.lit(True)), F.when(control, F.lit(False))))
    return contrast_by(df.withColumn(SIDE, F.explode(sides)), F.col(SIDE), on, compare_by, max_order, minimal, **rest)


def contrast_periods(df: DataFrame, ts: str, test_range: tuple, control_range: tuple, on: Sequence[str] | str, compare_by: Sequence[Clause], **rest) -> DataFrame:
    """Contrast of two half-open time ranges of one relation, in one scan; the ranges may not overlap."""
    (a, b), (c, d) = test_range, control_range
    t = F.col(ts)
    inside = lambda x, y: (t >= F.lit(x)) & (t < F.lit(y))
    side = F.when(inside(a, b), F.lit(True)).when(inside(c, d), F.lit(False))
    return contrast_by(df.filter(inside(a, b) | inside(c, d)), side, on, compare_by, **rest)
