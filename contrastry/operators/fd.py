"""Discovery of functional dependencies between single columns."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations, permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import FD


def discover(df: DataFrame, columns: Sequence[str], rsd: float = 0.02, at_once: int = 200) -> list[FD]:
    """FDs x -> y that hold on df: distinct (x, y) are as many as distinct x, and y is known where x is.

    Sketches of distinct counts, so many pairs in a pass, rule most pairs out; what they leave is confirmed exactly by grouping.
    Rows without x do not speak.
    """
    columns = list(columns)
    rows = df.select(*columns)
    pairs = list(combinations(columns, 2))
    single, both = {}, {}
    for start in range(0, max(len(pairs), 1), at_once):
        part = pairs[start : start + at_once]
        mine = columns if start == 0 else []
        got = rows.select(*[F.approx_count_distinct(c, rsd).alias(f"n{i}") for i, c in enumerate(mine)], *[F.approx_count_distinct(F.struct(x, y), rsd).alias(f"p{i}") for i, (x, y) in enumerate(part)]).first()
        single |= {c: got[f"n{i}"] for i, c in enumerate(mine)}
        both |= {frozenset(p): got[f"p{i}"] for i, p in enumerate(part)}
    maybe = [(x, y) for x, y in permutations(columns, 2) if both[frozenset((x, y))] <= single[x] * (1 + 8 * rsd) + 2]
    if not maybe:
        return []
    # Whatever breaks a dependency is a value of x with two of y, or with none known: one group by over (pair, x, y).
    out = []
    for start in range(0, len(maybe), at_once):
        part = maybe[start : start + at_once]
        cells = [F.when(F.col(x).isNotNull(), F.struct(F.lit(i).alias("pair"), F.col(x).cast("string").alias("x"), F.col(y).cast("string").alias("y"))) for i, (x, y) in enumerate(part)]
        seen = rows.select(F.explode(F.array_compact(F.array(*cells))).alias("cell")).select("cell.*").distinct()
        held = seen.groupBy("pair", "x").agg(F.count(F.lit(1)).alias("ys"), F.count("y").alias("known")).groupBy("pair").agg(F.max(F.col("ys") + F.when(F.col("known") < F.col("ys"), 1).otherwise(0)).alias("worst"))
        out += sorted(r.pair + start for r in held.filter("worst = 1").collect())  # a number a pair
    return [FD(*maybe[i]) for i in out]


def discovered_table(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """discover as a relation: determinant, dependent."""
    return df.sparkSession.createDataFrame([(f.lefts[0], f.right) for f in discover(df, columns)], "determinant string, dependent string")
