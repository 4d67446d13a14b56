"""Other engines: the unoptimised predecessor, a textbook Apriori miner, and FP-growth."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import risk_ratio, support
from ..operators.contrast import contrast_by
from ..sources.shared import written
from ..spec import PhysicalOptions


def predecessor(df: DataFrame, is_test: Column, on: Sequence[str], min_support: float = 0.01, min_ratio: float = 2.0, max_order: int = 3) -> DataFrame:
    """Risk ratio and support without any physical optimisation."""
    return contrast_by(df, is_test, on, [risk_ratio() >= min_ratio, support() >= min_support], max_order, True, PhysicalOptions.plain())


def as_items(df: DataFrame, on: Sequence[str]) -> DataFrame:
    """id and items: each row's known values as "column=value"."""
    items = F.array_compact(F.array(*[F.when(F.col(c).isNotNull(), F.concat(F.lit(f"{c}="), F.col(c).cast("string"))) for c in on]))
    return df.select(items.alias("items"))


def apriori(df: DataFrame, on: Sequence[str], min_support: float, max_order: int = 3) -> DataFrame:
    """Textbook join and prune: items (sorted array) and freq. Candidates of a level come from a self-join of the one before."""
    rows = written(as_items(df, on).select(F.array_sort("items").alias("items")).withColumn("row", F.monotonically_increasing_id()), "apriori")
    n = rows.count()
    level = written(rows.select(F.explode("items").alias("x")).groupBy("x").agg(F.count(F.lit(1)).alias("freq")).filter(F.col("freq") >= min_support * n).select(F.array("x").alias("items"), "freq"), "apriori-level")
    out = [level]
    for k in range(2, max_order + 1):
        a, b = level.select(F.col("items").alias("a")), level.select(F.col("items").alias("b"))
        joined = a.join(b, (F.slice("a", 1, k - 2) == F.slice("b", 1, k - 2)) & (F.element_at("a", -1) < F.element_at("b", -1)))
        grown = joined.select(F.concat("a", F.slice("b", k - 1, 1)).alias("cand")).filter(F.split(F.element_at("cand", -1), "=")[0] != F.split(F.element_at("cand", -2), "=")[0])
        subsets = grown.select("cand", F.explode(F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.filter("cand", lambda x, j: j != i))).alias("items"))
        held = subsets.join(level.select("items"), "items", "left_semi").groupBy("cand").count().filter(F.col("count") == k).select("cand")
        held = written(held, "apriori-candidates")
        if held.isEmpty():
            break
        # A row's sets of k items, each looked up among the candidates: an equi join.
        subsets_of = rows.select("row", F.col("items").alias("rest"), F.array().cast("array<string>").alias("cand"))
        for _ in range(k):
            places = F.when(F.size("rest") > 0, F.sequence(F.lit(1), F.size("rest"))).otherwise(F.array().cast("array<int>"))
            subsets_of = subsets_of.select("row", "cand", "rest", F.explode(places).alias("p")).select("row", F.concat("cand", F.slice("rest", F.col("p"), 1)).alias("cand"), F.slice("rest", F.col("p") + 1, F.size("rest")).alias("rest"))
        hits = subsets_of.select("cand").join(held, "cand", "left_semi")
        level = written(hits.groupBy(F.col("cand").alias("items")).agg(F.count(F.lit(1)).alias("freq")).filter(F.col("freq") >= min_support * n), "apriori-level")
        out.append(level)
    found = out[0]
    for more in out[1:]:
        found = found.unionByName(more)
    return found


def fpgrowth(df: DataFrame, on: Sequence[str], min_support: float, max_order: int = 3) -> DataFrame:
    """Frequent sets of up to max_order items by MLlib: items (sorted array) and freq."""
    model = FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=1.0).fit(as_items(df, on))
    return model.freqItemsets.filter(F.size("items") <= max_order).select(F.array_sort("items").alias("items"), "freq")


def as_item_arrays(found: DataFrame, on: Sequence[str]) -> DataFrame:
    """Contrast results as item arrays, to compare with the miners."""
    items = F.array_sort(F.array_compact(F.array(*[F.when(F.expr(f"(mask >> {i}) & 1") == 1, F.concat(F.lit(f"{c}="), F.col(c).cast("string"))) for i, c in enumerate(on)])))
    return found.select(items.alias("items"), F.col("test_count").alias("freq"))
