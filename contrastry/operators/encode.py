"""From two relations to encoded, weighted rows: tagging, first-level counts, item dictionary, codes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.shared import numbered, written
from ..spec import AggView, ContrastSpec

NULL_ITEM = "\x00null"
SIMPLE = (T.StringType, T.NumericType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType, T.CharType, T.VarcharType)
CODE_BITS = 21


def check_dimensions(df: DataFrame, spec: ContrastSpec) -> None:
    have = {f.name.lower(): f for f in df.schema.fields}
    for c in spec.on:
        if c.lower() not in have:
            raise ValueError(f"ON column {c} is not in the input")
        if not isinstance(have[c.lower()].dataType, SIMPLE):
            raise ValueError(f"ON column {c} is {have[c.lower()].dataType.simpleString()}; project a simple field first")


def tag(df: DataFrame, is_test: Column, spec: ContrastSpec) -> DataFrame:
    """d<i>: dimensions as text; t<j>, c<j>: what a row adds to aggregate j in test and in control. Rows with an unknown side go."""
    check_dimensions(df, spec)
    item = lambda c: F.col(c).cast("string") if spec.null_policy == "skip" else F.coalesce(F.col(c).cast("string"), F.lit(NULL_ITEM))
    dims = [item(c).alias(f"d{i}") for i, c in enumerate(spec.on)]
    rows = df.filter(is_test.isNotNull())
    parts = []
    for j, agg in enumerate(spec.aggs):
        x = agg.summand().cast("long" if agg.is_count else "double")
        parts += [F.when(is_test, x).otherwise(F.lit(0).cast(x_type(agg))).alias(f"t{j}"), F.when(is_test, F.lit(0).cast(x_type(agg))).otherwise(x).alias(f"c{j}")]
    return rows.select(*dims, *parts)


def x_type(agg) -> str:
    return "long" if agg.is_count else "double"


def sums(spec: ContrastSpec) -> list[Column]:
    return [F.sum(f"{s}{j}").alias(f"{s}{j}") for j in range(len(spec.aggs)) for s in "tc"]


def weights(spec: ContrastSpec) -> list[str]:
    return [f"{s}{j}" for j in range(len(spec.aggs)) for s in "tc"]


def level_one(tagged: DataFrame, spec: ContrastSpec) -> DataFrame:
    """Sums by (col, value), and over all rows under col -1: one scan, partially aggregated before the shuffle."""
    cells = [F.struct(F.lit(-1).alias("col"), F.lit(None).cast("string").alias("value"))]
    cells += [F.struct(F.lit(i).alias("col"), F.col(f"d{i}").alias("value")) for i in range(len(spec.on))]
    rows = tagged.select(F.explode(F.array(*cells)).alias("cell"), *weights(spec)).select("cell.col", "cell.value", *weights(spec))
    return rows.filter("col = -1 or value is not null").groupBy("col", "value").agg(*sums(spec))


def views(spec: ContrastSpec, totals: dict) -> dict[str, AggView]:
    found = {}
    for j, agg in enumerate(spec.aggs):
        total = lambda s: F.lit(totals.get(f"{s}{j}") or 0).cast(x_type(agg))  # noqa: B023, E731
        found[agg.name] = AggView(total("t"), F.col(f"t{j}"), total("c"), F.col(f"c{j}"))
    return found


def evaluated(counts: DataFrame, spec: ContrastSpec, totals: dict) -> DataFrame:
    """counts with a score for each metric, passes (all clauses) and viable (no anti-monotone clause fails)."""
    v = views(spec, totals)
    scored = counts.select("*", *[c.metric.h(v).alias(f"m_{c.metric.name}") for c in spec.compare_by])
    passes, viable = F.lit(True), F.lit(True)
    for c in spec.compare_by:
        ok = c.test(F.col(f"m_{c.metric.name}"))
        passes = passes & ok
        if c.metric.antimonotone and c.op == ">=":
            viable = viable & ok
        if c.metric.prune is not None and spec.support > 0:
            held = F.coalesce(c.metric.prune(v, spec.support), F.lit(False))
            viable, passes = viable & held, passes & held
    return scored.withColumn("passes", passes).withColumn("viable", viable)


def alive(scored: DataFrame, spec: ContrastSpec) -> DataFrame:
    """What may be extended."""
    return scored.filter(F.col("viable") & ~F.col("passes")) if spec.minimal else scored.filter("viable")


def dictionary(items: DataFrame, local: bool) -> tuple[DataFrame, dict[int, int]]:
    """Codes 1, 2, ... of (col, value), and the number of values by column; columns with few values first.

    The table holds only values that can still be extended. local: it is a local relation, which is numbered on the driver.
    """
    spark = items.sparkSession
    items = items.select("col", "value")
    if not local:
        items = written(items, "live-items")
        sizes = {r["col"]: r["count"] for r in items.groupBy("col").count().collect()}  # a number a column
        rank = {c: i for i, c in enumerate(by_cardinality(sizes))}
        if not rank:
            return items.withColumn("code", F.lit(0)), sizes
        place = F.element_at(F.create_map(*[F.lit(x) for pair in rank.items() for x in pair]), F.col("col"))
        return numbered(items.withColumn("place", place), [F.col("place"), F.col("value")], "code").drop("place"), sizes
    rows = sorted((r["col"], r["value"]) for r in items.collect())
    sizes = {}
    for c, _ in rows:
        sizes[c] = sizes.get(c, 0) + 1
    rank = {c: i for i, c in enumerate(by_cardinality(sizes))}
    rows.sort(key=lambda r: (rank[r[0]], r[1]))
    return spark.createDataFrame([(c, v, i + 1) for i, (c, v) in enumerate(rows)], "col int, value string, code int"), sizes


def by_cardinality(sizes: dict[int, int]) -> list[int]:
    """Columns, those with few live values first: their codes change seldom along the rows."""
    return sorted(sizes, key=lambda c: (sizes[c], c))


def to_codes(tagged: DataFrame, items: DataFrame, columns: list[int], spec: ContrastSpec, sizes: dict[int, int]) -> DataFrame:
    """k<i>: code of each dimension's value or 0; rows that hold fewer than two items go; equal rows collapse.

    A column's part of the dictionary is broadcast up to broadcast_items values, else joined as Spark sees fit.
    """
    rows = tagged
    for i in columns:
        side = items.filter(F.col("col") == i).select(F.col("value").alias(f"v{i}"), F.col("code").alias(f"k{i}"))
        side = F.broadcast(side) if sizes[i] <= spec.options.broadcast_items else side
        rows = rows.join(side, F.col(f"d{i}") == F.col(f"v{i}"), "left")
    codes = [F.coalesce(F.col(f"k{i}"), F.lit(0)).alias(f"k{i}") for i in columns]
    rows = rows.select(*codes, *weights(spec))
    held = sum((F.when(F.col(f"k{i}") > 0, 1).otherwise(0) for i in columns), F.lit(0))
    rows = rows.filter(held >= 2)
    if spec.options.collapse:
        rows = rows.groupBy(*[f"k{i}" for i in columns]).agg(*sums(spec))
    if spec.options.layout == "row":
        rows = rows.select(F.array(*[f"k{i}" for i in columns]).alias("items"), *weights(spec))
    return rows
