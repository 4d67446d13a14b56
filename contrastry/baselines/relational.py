"""Contrast as ordinary grouping: grouping sets, a full cube, a union of GROUP BYs, and the cube form of an intervention."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.contrast import SIDE
from ..operators.encode import evaluated, sums, tag, weights
from ..sources.shared import written
from ..spec import Clause, ContrastSpec


def _finish(cells: DataFrame, tagged: DataFrame, spec: ContrastSpec, types: list) -> DataFrame:
    """cells: d0.., mask and sums. Clauses, and with minimality the anti-joins against smaller results."""
    totals = tagged.agg(*sums(spec)).first().asDict()
    scored = evaluated(cells, spec, totals).filter("passes")
    order = F.expr("bit_count(mask)").cast("int")
    found = scored.select(*[F.col(f"d{i}").cast(types[i]).alias(c) for i, c in enumerate(spec.on)], order.alias("ord"), "mask", F.col("t0").alias("test_count"), F.col("c0").alias("control_count"), *[F.col(f"m_{c.metric.name}").cast("double").alias(c.metric.name) for c in spec.compare_by])
    if not spec.minimal:
        return found
    # Smaller passing sets are met by an equi anti join for each pair of column subsets of which both are among the results.
    found = written(found, "baseline-passing")
    masks = sorted((r.mask for r in found.select("mask").distinct().collect()), key=lambda m: (m.bit_count(), m))  # at most one for each column subset
    parts = []
    for mask in masks:
        rows = found.filter(F.col("mask") == mask)
        for less in masks:
            if less != mask and less & mask == less:
                cols = [c for i, c in enumerate(spec.on) if less >> i & 1]
                side = found.filter(F.col("mask") == less).select(*[F.col(c).alias(f"q_{c}") for c in cols])
                same = F.lit(True)
                for c in cols:
                    same = same & F.col(c).eqNullSafe(F.col(f"q_{c}"))
                rows = rows.join(side, same, "left_anti")
        parts.append(rows)
    out = parts[0] if parts else found
    for more in parts[1:]:
        out = out.unionAll(more)
    return out


def _prepared(df: DataFrame, is_test: Column, on: Sequence[str], compare_by: Sequence[Clause], max_order: int, minimal: bool):
    spec = ContrastSpec(tuple(on), tuple(compare_by), max_order, minimal)
    sided = df.withColumn(SIDE, is_test)
    return tag(sided, F.col(SIDE), spec), spec, [sided.schema[c].dataType for c in on]


def _masked(grouped: DataFrame, m: int, order: int) -> DataFrame:
    """mask from the grouping id (first column highest, 1 for absent); rows with a null among present dimensions go."""
    bits = [F.shiftleft((F.shiftright("gid", m - 1 - i).bitwiseAND(F.lit(1)) == 0).cast("long"), i) for i in range(m)]
    mask = bits[0]
    for b in bits[1:]:
        mask = mask.bitwiseOR(b)
    rows = grouped.withColumn("mask", mask).filter(F.expr("bit_count(mask)").between(1, order))
    for i in range(m):
        rows = rows.filter(F.col(f"d{i}").isNotNull() | (F.shiftright("mask", i).bitwiseAND(F.lit(1)) == 0))
    return rows


def grouping_sets(df: DataFrame, is_test: Column, on: Sequence[str], compare_by: Sequence[Clause], max_order: int = 3, minimal: bool = True) -> DataFrame:
    """One GROUP BY GROUPING SETS over all column subsets."""
    tagged, spec, types = _prepared(df, is_test, on, compare_by, max_order, minimal)
    dims = [f"d{i}" for i in range(len(on))]
    sets = [[F.col(dims[i]) for i in s] for n in range(1, min(max_order, len(on)) + 1) for s in combinations(range(len(on)), n)]
    grouped = tagged.groupingSets(sets, *[F.col(d) for d in dims]).agg(F.grouping_id().alias("gid"), *sums(spec))
    return _finish(_masked(grouped, len(on), max_order), tagged, spec, types)


def full_cube(df: DataFrame, is_test: Column, on: Sequence[str], compare_by: Sequence[Clause], max_order: int = 3, minimal: bool = True) -> DataFrame:
    """A CUBE over all columns, cut to max_order afterwards."""
    tagged, spec, types = _prepared(df, is_test, on, compare_by, max_order, minimal)
    grouped = tagged.cube(*[f"d{i}" for i in range(len(on))]).agg(F.grouping_id().alias("gid"), *sums(spec))
    return _finish(_masked(grouped, len(on), max_order), tagged, spec, types)


def union_of_groupbys(df: DataFrame, is_test: Column, on: Sequence[str], compare_by: Sequence[Clause], max_order: int = 3, minimal: bool = True) -> DataFrame:
    """A GROUP BY for each column subset, united."""
    tagged, spec, types = _prepared(df, is_test, on, compare_by, max_order, minimal)
    out = None
    for n in range(1, min(max_order, len(on)) + 1):
        for s in combinations(range(len(on)), n):
            rows = tagged
            for i in s:
                rows = rows.filter(F.col(f"d{i}").isNotNull())
            part = rows.groupBy(*[f"d{i}" for i in s]).agg(*sums(spec))
            part = part.select(*[(F.col(f"d{i}") if i in s else F.lit(None).cast("string")).alias(f"d{i}") for i in range(len(on))], F.lit(sum(1 << i for i in s)).cast("long").alias("mask"), *weights(spec))
            out = part if out is None else out.unionAll(part)
    return _finish(out, tagged, spec, types)


def cube_intervention(test: DataFrame, control: DataFrame, on: Sequence[str], threshold: float, min_support: float = 0.0) -> DataFrame:
    """Intervention ratio on row counts from a cube of each query, joined cell by cell: ON columns, mask, counts, intervention."""
    sides = []
    for name, rows in (("t", test), ("c", control)):
        dims = rows.select(*[F.col(c).cast("string").alias(f"d{i}") for i, c in enumerate(on)])
        cube = dims.cube(*[f"d{i}" for i in range(len(on))]).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias(f"{name}0"))
        sides.append(_masked(cube, len(on), len(on)).drop("gid").select(*[F.col(f"d{i}").alias(f"{name}_d{i}") for i in range(len(on))], F.col("mask").alias(f"{name}_mask"), f"{name}0"))
    same = F.col("t_mask") == F.col("c_mask")
    for i in range(len(on)):
        same = same & F.col(f"t_d{i}").eqNullSafe(F.col(f"c_d{i}"))
    both = sides[0].join(sides[1], same, "full_outer")
    n_t, n_c = test.count(), control.count()
    a, b = F.coalesce("t0", F.lit(0)), F.coalesce("c0", F.lit(0))
    score = F.when(F.lit(n_c) - b != 0, (F.lit(n_t) - a) / F.nullif(F.lit(n_c) - b, F.lit(0))).when(F.lit(n_t) - a > 0, F.lit(float("inf")))
    types = [test.schema[c].dataType for c in on]
    out = both.select(*[F.coalesce(f"t_d{i}", f"c_d{i}").cast(types[i]).alias(c) for i, c in enumerate(on)], F.coalesce("t_mask", "c_mask").alias("mask"), a.alias("test_count"), b.alias("control_count"), score.cast("double").alias("intervention"))
    return out.filter((F.col("intervention") >= threshold) & (F.col("test_count") >= min_support * n_t))
