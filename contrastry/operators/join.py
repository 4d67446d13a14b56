"""Contrast over a join of facts with dimension tables.

join_first: join, then contrast. aggregate_first: facts are grouped by key and fact dimensions into
weighted cells before the join, which is exact for all summable metrics and lets the join see few
rows. key_pushdown: the contrast runs on the key alone by risk ratio, only tuples of the dimension
table that passed or share a value with one that did are joined; this loses explanations, as a value's
risk ratio is no mean of its keys' (agreement measures how many). sound_pushdown: keys are kept by a
bound that holds. Let P be the test share of all rows, w the share of rows that an explanation matches
and theta >= 1 the ratio it must reach: its own test share is then at least theta P / (1 + (theta - 1) w),
which falls as w grows; with w_max, the largest share of rows of any one dimension value, it is at
least theta P / (1 + (theta - 1) w_max). A share is a weighted mean over cells (key, fact values), so
some cell reaches that bound. Below a ratio of 1 nothing of this holds, and all strategies but the
printed one fall back on aggregate_first. adaptive: sound_pushdown where the dimension table is too
large to broadcast, the candidate keys are few and lead to a small part of it; else aggregate_first.

Facts are scanned once by all strategies but join_first and key_pushdown: cells are written and what
follows (shares, bound, candidate keys, the contrast itself) reads them.
"""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import risk_ratio
from ..sources.shared import written
from ..spec import FD, Clause, ContrastSpec, PhysicalOptions
from . import levelwise
from .contrast import SIDE, contrast_by
from .encode import NULL_ITEM, sums, weights, x_type


@dataclass(frozen=True)
class JoinDim:
    """A dimension table, the fact (or earlier dimension) column that refers to it, and its key."""

    table: DataFrame
    foreign: str
    key: str

    def checked(self) -> "JoinDim":
        """Raise when the key is not unique: a repeated key would multiply rows."""
        if not self.table.groupBy(self.key).count().filter("count > 1").isEmpty():
            raise ValueError(f"{self.key} is not a key of the dimension table")
        return self


def flattened(dims: Sequence[JoinDim]) -> JoinDim:
    """A snowflake as one dimension table: later tables are joined onto the first."""
    first, table = dims[0], dims[0].table
    for d in dims[1:]:
        side = d.table if d.foreign == d.key else d.table.withColumnRenamed(d.key, f"key_{d.key}")
        table = table.join(side, d.foreign, "left") if d.foreign == d.key else table.join(side, F.col(d.foreign) == F.col(f"key_{d.key}"), "left").drop(f"key_{d.key}")
    return JoinDim(table, first.foreign, first.key)


def _joined(facts: DataFrame, dim: JoinDim, how: str = "inner") -> DataFrame:
    if dim.foreign not in facts.columns:
        raise ValueError(f"the facts have no column {dim.foreign}")
    side = dim.table.withColumnRenamed(dim.key, "join_key")
    return facts.join(side, F.col(dim.foreign) == F.col("join_key"), how).drop("join_key")


@dataclass(frozen=True)
class _Query:
    """A bound contrast over facts (with their side) and one dimension table; own: ON columns of the facts."""

    sided: DataFrame
    dim: JoinDim
    spec: ContrastSpec
    key_limit: int
    v_fraction_limit: float

    @property
    def own(self) -> list[str]:
        return [c for c in self.spec.on if c not in self.dim.table.columns]

    @property
    def attributes(self) -> list[str]:
        return [c for c in self.spec.on if c in self.dim.table.columns]

    @property
    def theta(self) -> float | None:
        return next((c.threshold for c in self.spec.compare_by if c.metric.name == "risk_ratio" and c.op == ">="), None)

    @property
    def by_ratio(self) -> bool:
        """Whether the query is one that keys can be pruned for: risk ratio, with or without support."""
        return self.theta is not None and {c.metric.name for c in self.spec.compare_by} <= {"risk_ratio", "support"} and all(c.op == ">=" for c in self.spec.compare_by)


def contrast_join(facts: DataFrame, is_test: Column, dims: Sequence[JoinDim], on: Sequence[str], compare_by: Sequence[Clause], strategy: str = "adaptive", key_limit: int = 5000, v_fraction_limit: float = 0.5, max_order: int = 3, minimal: bool = True, options: PhysicalOptions | None = None, fds: Sequence[FD] | None = None, null_policy: str = "skip") -> DataFrame:
    """Contrast over facts joined with dims; the result is that of contrast_by over the join, but for key_pushdown."""
    dim = flattened([d.checked() for d in dims])
    if dim.foreign not in facts.columns:
        raise ValueError(f"the facts have no column {dim.foreign}")
    sided = facts.withColumn(SIDE, is_test).filter(F.col(SIDE).isNotNull())
    spec = ContrastSpec(tuple(on), tuple(compare_by), max_order, minimal, tuple(fds or ()), null_policy, options or PhysicalOptions())
    q = _Query(sided, dim, spec, key_limit, v_fraction_limit)
    ways = {"join_first": join_first, "aggregate_first": aggregate_first, "key_pushdown": key_pushdown, "sound_pushdown": sound_pushdown, "adaptive": adaptive}
    if strategy not in ways:
        raise ValueError(f"unknown strategy {strategy}")
    return ways[strategy](q)


def join_first(q: _Query) -> DataFrame:
    return contrast_by(_joined(q.sided, q.dim), F.col(SIDE), q.spec.on, q.spec.compare_by, q.spec.max_order, q.spec.minimal, q.spec.options, q.spec.fds, q.spec.null_policy)


def _reads_dimension(q: _Query) -> bool:
    """Whether a metric sums an expression over a column that only the dimension table has."""
    only = {c.lower() for c in q.dim.table.columns} - {c.lower() for c in q.sided.columns}
    return any(a.expr and {w.lower() for w in re.findall(r"[A-Za-z_]\w*", a.expr)} & only for a in q.spec.aggs)


def cells_of(q: _Query) -> DataFrame:
    """The facts that the dimension table knows, summed by key and own dimensions: one scan, partly aggregated before the shuffle."""
    parts = []
    for j, agg in enumerate(q.spec.aggs):
        x = agg.summand().cast(x_type(agg))
        parts += [F.sum(F.when(F.col(SIDE), x).otherwise(F.lit(0))).alias(f"t{j}"), F.sum(F.when(F.col(SIDE), F.lit(0)).otherwise(x)).alias(f"c{j}")]
    cells = q.sided.groupBy(q.dim.foreign, *[c for c in q.own if c != q.dim.foreign]).agg(*parts)
    return cells.join(q.dim.table.select(F.col(q.dim.key).alias("join_key")), F.col(q.dim.foreign) == F.col("join_key"), "left_semi")


def _tagged(rows: DataFrame, spec: ContrastSpec) -> DataFrame:
    item = lambda c: F.col(c).cast("string") if spec.null_policy == "skip" else F.coalesce(F.col(c).cast("string"), F.lit(NULL_ITEM))
    return rows.select(*[item(c).alias(f"d{i}") for i, c in enumerate(spec.on)], *weights(spec))


def _over_cells(q: _Query, cells: DataFrame) -> DataFrame:
    rows = _joined(cells, q.dim)
    return levelwise.mine(_tagged(rows, q.spec), q.spec, [rows.schema[c].dataType for c in q.spec.on])


def aggregate_first(q: _Query) -> DataFrame:
    """Facts grouped by key and fact dimensions, joined as weighted rows, contrasted."""
    return join_first(q) if _reads_dimension(q) else _over_cells(q, written(cells_of(q), "join-cells"))


def melted(q: _Query) -> DataFrame:
    """join_key, col and value of every known attribute of the dimension table."""
    pairs = F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).cast("string").alias("value")) for c in q.attributes])
    return q.dim.table.select(F.col(q.dim.key).alias("join_key"), F.explode(pairs).alias("x")).select("join_key", "x.col", "x.value").filter("value is not null")


def share_bound(theta: float, share: float, widest: float) -> float:
    """The test share that some cell of an explanation with risk ratio theta reaches, when it matches at most the share widest of all rows."""
    return theta * share / (1 + (theta - 1) * widest)


def sound_keys(q: _Query, cells: DataFrame) -> DataFrame:
    """join_key of the keys of which some cell over at most max_order - 1 fact dimensions reaches the bound."""
    total = cells.agg(F.sum("t0").alias("a"), F.sum("c0").alias("b")).first()
    gt, n = total.a or 0, (total.a or 0) + (total.b or 0)
    by_key = cells.groupBy(F.col(q.dim.foreign).alias("join_key")).agg(F.sum(F.col("t0") + F.col("c0")).alias("n"))
    widest = melted(q).join(by_key, "join_key").groupBy("col", "value").agg(F.sum("n").alias("n")).agg(F.max("n")).first()[0] or 0
    bound = share_bound(q.theta, gt / max(1, n), widest / max(1, n)) - 1e-12
    keys = None
    for k in range(0, min(q.spec.max_order - 1, len(q.own)) + 1):
        for cols in combinations([c for c in q.own if c != q.dim.foreign], k):
            sums_ = cells.groupBy(q.dim.foreign, *cols).agg(F.sum("t0").alias("a"), F.sum("c0").alias("b"))
            part = sums_.filter(F.col("a") >= bound * (F.col("a") + F.col("b"))).select(F.col(q.dim.foreign).alias("join_key"))
            keys = part if keys is None else keys.unionByName(part)
    return keys.distinct()


def printed_keys(q: _Query) -> DataFrame:
    """Keys whose own risk ratio reaches the threshold."""
    counts = contrast_by(q.sided, F.col(SIDE), [q.dim.foreign], [risk_ratio() >= q.theta], 1, True, q.spec.options)
    return counts.select(F.col(q.dim.foreign).alias("join_key"))


def candidate_rows(q: _Query, keys: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Seeds (col, value) that the keys hold, and the dimension rows that hold a seed."""
    pairs = melted(q)
    seeds = written(pairs.join(keys, "join_key", "left_semi").select("col", "value").distinct(), "join-seeds")
    near = pairs.join(seeds, ["col", "value"], "left_semi").select("join_key").distinct()
    return seeds, written(q.dim.table.withColumnRenamed(q.dim.key, "join_key").join(near, "join_key", "left_semi").withColumnRenamed("join_key", q.dim.key), "join-candidates")


def _with_candidates(q: _Query, cells: DataFrame, seeds: DataFrame, chosen: DataFrame) -> DataFrame:
    """The contrast over cells joined with the candidate rows only; the globals are those of the whole join, other facts stay without attributes."""
    total = cells.agg(*sums(q.spec)).first().asDict()
    rows = _joined(cells, JoinDim(chosen, q.dim.foreign, q.dim.key), "left")
    at = {c: i for i, c in enumerate(q.spec.on)}
    number = F.element_at(F.create_map(*[x for c in q.attributes for x in (F.lit(c), F.lit(at[c]))]), F.col("col"))
    seeded, own = seeds.select(number.alias("col"), "value"), [at[c] for c in q.own]
    keep = lambda counts: counts.join(F.broadcast(seeded) if seeds.limit(q.spec.options.broadcast_items + 1).count() <= q.spec.options.broadcast_items else seeded, ["col", "value"], "left_semi").unionByName(counts.filter(F.col("col").isin(own)) if own else counts.limit(0))
    return levelwise.mine(_tagged(rows, q.spec), q.spec, [rows.schema[c].dataType for c in q.spec.on], totals={k: v or 0 for k, v in total.items()}, item_filter=keep)


def key_pushdown(q: _Query) -> DataFrame:
    """Join only with the dimension rows that keys with a high risk ratio of their own lead to."""
    if not q.by_ratio or q.spec.null_policy != "skip":
        raise ValueError("pushdown is for risk ratio and support, with null attributes skipped")
    keys = written(printed_keys(q), "join-keys")
    if keys.limit(q.key_limit + 1).count() > q.key_limit:
        return join_first(q)
    return _with_candidates(q, written(cells_of(q), "join-cells"), *candidate_rows(q, keys))


def sound_pushdown(q: _Query) -> DataFrame:
    """Join only with the dimension rows that a passing explanation can need; where the bound says nothing, aggregate_first."""
    if not q.by_ratio or q.theta < 1 or q.spec.null_policy != "skip" or not q.attributes:
        return aggregate_first(q)
    cells = written(cells_of(q), "join-cells")
    return _with_candidates(q, cells, *candidate_rows(q, written(sound_keys(q, cells), "join-keys")))


def adaptive(q: _Query) -> DataFrame:
    """What the sizes found at run time suggest; always exact."""
    if _reads_dimension(q):
        return join_first(q)
    cells = written(cells_of(q), "join-cells")
    small = q.spec.options.broadcast_items
    if not q.by_ratio or q.theta < 1 or q.spec.null_policy != "skip" or not q.attributes or q.dim.table.limit(small + 1).count() <= small:
        return _over_cells(q, cells)
    keys = written(sound_keys(q, cells), "join-keys")
    if keys.limit(q.key_limit + 1).count() > q.key_limit:
        return _over_cells(q, cells)
    seeds, chosen = candidate_rows(q, keys)
    if chosen.count() > q.v_fraction_limit * q.dim.table.count():
        return _over_cells(q, cells)
    return _with_candidates(q, cells, seeds, chosen)


def agreement(found: DataFrame, reference: DataFrame, on: Sequence[str]) -> DataFrame:
    """expected, found, missing and spurious explanations of a result against a reference, with recall and precision (null without rows)."""
    key = lambda df, name: df.select("mask", *[F.col(c) for c in on]).withColumn(name, F.lit(1))
    x, y = key(found, "in_found").alias("x"), key(reference, "in_reference").alias("y")
    same = F.col("x.mask") == F.col("y.mask")
    for c in on:
        same = same & F.col(f"x.{c}").eqNullSafe(F.col(f"y.{c}"))
    both = x.join(y, same, "full_outer").agg(F.count("in_reference").alias("expected"), F.count("in_found").alias("found"), F.count_if(F.col("in_found").isNotNull() & F.col("in_reference").isNotNull()).alias("shared"))
    return both.select("expected", "found", (F.col("expected") - F.col("shared")).alias("missing"), (F.col("found") - F.col("shared")).alias("spurious"), F.try_divide("shared", "expected").alias("recall"), F.try_divide("shared", "found").alias("precision"))
