"""When bitmaps count faster than hashing: while the product of the columns' cardinalities stays below a ratio measured on the machine."""

from __future__ import annotations

import time
from functools import lru_cache
from itertools import combinations
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.shared import written


def choose(cells: float, ratio: float) -> bool:
    """Whether bitmaps are used for a column subset with so many value combinations."""
    return cells < ratio


def and_count(cards: list[int], order: int) -> int:
    """Bitmap intersections that all subsets of the columns up to an order need."""
    total = 0
    for n in range(2, order + 1):
        for s in combinations(cards, n):
            cells = 1
            for c in s:
                cells *= c
            total += cells
    return total


def calibrate(spark: SparkSession, rows: int = 200_000, card: int = 8) -> float:
    """Ratio from one measurement: hashing time over bitmap time, times the cells measured."""
    from ..functions.metrics import support
    from ..operators.contrast import contrast_by
    from ..spec import PhysicalOptions

    df = spark.range(rows).select(*[F.pmod(F.xxhash64("id", F.lit(i)), F.lit(card)).cast("string").alias(f"x{i}") for i in range(3)], (F.col("id") % 2 == 0).alias("side"))
    took = {}
    for mode in ("off", "all"):
        for _ in range(2):
            t = time.perf_counter()
            contrast_by(df, F.col("side"), ["x0", "x1", "x2"], [support() >= 1e-9], minimal=False, options=PhysicalOptions(bitmap=mode, collapse=False)).write.format("noop").mode("overwrite").save()
            took[mode] = time.perf_counter() - t
    return took["off"] / (took["all"] / card**3)


def distinct_counts(df: DataFrame, subsets: list[tuple[str, ...]], at_once: int = 500) -> DataFrame:
    """subset (its number) and n: distinct value combinations of each column subset, null as a value.

    Subsets of a batch are exploded from each row and grouped, so plans and rows stay of bounded width whatever the number of subsets.
    """
    widest = max((len(s) for s in subsets), default=1)
    out = None
    for start in range(0, len(subsets), at_once):
        part = subsets[start : start + at_once]
        cells = [F.struct(F.lit(start + i).alias("subset"), *[(F.col(s[k]).cast("string") if k < len(s) else F.lit(None).cast("string")).alias(f"v{k}") for k in range(widest)]) for i, s in enumerate(part)]
        rows = df.select(F.explode(F.array(*cells)).alias("cell")).select("cell.*").distinct().groupBy("subset").agg(F.count(F.lit(1)).alias("n"))
        out = rows if out is None else out.unionByName(rows)
    return out if out is not None else df.sparkSession.createDataFrame([], "subset int, n long")


def combo_count(df: DataFrame, on: list[str], order: int = 3) -> DataFrame:
    """columns, occurring (distinct value combinations) and possible (product of cardinalities) for each subset of so many columns."""
    spark, subsets = df.sparkSession, list(combinations(on, order))
    cells = written(df.select(*on).distinct(), "distinct-rows")
    single = {r.subset: r.n for r in distinct_counts(cells, [(c,) for c in on]).collect()}  # a number a column
    card = {c: single.get(i, 0) for i, c in enumerate(on)}
    names = spark.createDataFrame([(i, ",".join(s), prod(card[c] for c in s)) for i, s in enumerate(subsets)], "subset int, columns string, possible long")
    return names.join(distinct_counts(cells, subsets), "subset", "left").select("columns", F.coalesce("n", F.lit(0)).alias("occurring"), "possible")


@lru_cache(maxsize=8)
def _measured(app: str) -> float:
    return calibrate(SparkSession.getActiveSession())


def ratio_of(spark: SparkSession, given: float | None) -> float:
    """The given ratio, or the one measured once for this application."""
    return given if given is not None else _measured(spark.sparkContext.applicationId)
