"""Diagnosis by weighted set cover over contrast results."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import diagnosis_cost, support
from ..sources.shared import DRIVER_ROWS, numbered, settled, written
from .anti import _by_mask, _matches
from .contrast import contrast


def membership(test: DataFrame, explanations: DataFrame, on: Sequence[str]) -> DataFrame:
    """set_id, element (a number for each distinct test row) and weight: which rows each explanation covers; one equi-join for each column subset."""
    elements = written(test.groupBy(*on).agg(F.count(F.lit(1)).alias("weight")).withColumn("element", F.monotonically_increasing_id()), "elements")
    out = None
    for cols, part in _by_mask(explanations, on):
        _, same = _matches(part, cols)
        side = part.select("set_id", *[F.col(c).alias(f"x_{c}") for c in cols])
        hit = elements.join(side, same).select("set_id", "element", "weight")
        out = hit if out is None else out.unionByName(hit)
    return out if out is not None else elements.select(F.lit(0).alias("set_id"), "element", "weight").limit(0)


def _rounds(members: list[tuple[int, int, int, float]]) -> list[tuple[int, int, int]]:
    """weighted_set_cover's rounds for members (set_id, element, weight, cost) that are held here."""
    chosen, k = [], 0
    while members:
        gain: dict[int, int] = {}
        cost = {}
        for s, _, w, c in members:
            gain[s] = gain.get(s, 0) + w
            cost[s] = c
        rank = {s: (cost[s] / g, s) for s, g in gain.items()}
        best: dict[int, tuple] = {}
        for s, e, *_ in members:
            best[e] = min(best.get(e, rank[s]), rank[s])
        now = set(gain) - {s for s, e, *_ in members if rank[s] > best[e]}
        done = {e for s, e, *_ in members if s in now}
        chosen += [(s, k, gain[s]) for s in sorted(now)]
        members = [m for m in members if m[1] not in done]
        k += 1
    return chosen


def weighted_set_cover(members: DataFrame, costs: DataFrame, driver_rows: int = DRIVER_ROWS) -> DataFrame:
    """set_id, round and newly covered weight of greedily chosen sets: lowest cost for each newly covered row first, of equal ones the smallest set_id.

    Sets whose rate is no worse than that of any set sharing an element are independent, so all of them
    are chosen in one round: the order among them does not matter, and rounds are few. Each round takes
    at least the best set of all, so rounds end when every element is covered. Once so few memberships are
    left that the driver can hold them, it finishes the same rounds.
    """
    left, number = settled(members.join(costs, "set_id").select("set_id", "element", "weight", "cost"), "cover", driver_rows)
    chosen, k = [], 0
    while number is None and not left.isEmpty():
        rates = left.groupBy("set_id", "cost").agg(F.sum("weight").alias("gain")).select("set_id", "gain", (F.col("cost") / F.col("gain")).alias("rate"))
        ranked = left.select("set_id", "element").join(rates, "set_id")
        best = ranked.groupBy("element").agg(F.min(F.struct("rate", "set_id")).alias("best"))
        beaten = ranked.join(best, "element").filter(F.struct("rate", "set_id") > F.col("best")).select("set_id").distinct()
        now = written(rates.join(beaten, "set_id", "left_anti").select("set_id", F.lit(k).alias("round"), "gain"), "cover-round")
        chosen.append(now)
        done = left.join(now, "set_id", "left_semi").select("element").distinct()
        left, number = settled(left.join(done, "element", "left_anti"), "cover", driver_rows)
        k += 1
    rest = _rounds([tuple(r) for r in left.collect()]) if number else []
    out = members.sparkSession.createDataFrame([(s, k + n, g) for s, n, g in rest], "set_id long, round int, gain long")
    for more in chosen:
        out = out.unionByName(more)
    return out


def diagnose(test: DataFrame, control: DataFrame, on: Sequence[str], alpha: float = 0.01, max_order: int = 2, min_support: float = 0.0, max_cost: float = float("inf")) -> DataFrame:
    """Explanations chosen to cover the test rows at low total cost, with the round and the rows they newly cover.

    Ties go to the smaller mask, then to the smaller values in the order of ON.
    """
    clauses = [diagnosis_cost(alpha) <= max_cost]
    if min_support:
        clauses.append(support() >= min_support)
    found = contrast(test, control, on, clauses, max_order, minimal=False).filter("test_count > 0")
    marked = written(numbered(found, [F.col("mask"), *[F.col(c) for c in on]], "set_id"), "explanations")
    chosen = weighted_set_cover(membership(test, marked, on), marked.select("set_id", F.col("diagnosis_cost").alias("cost")))
    return marked.join(chosen, "set_id").drop("set_id")
