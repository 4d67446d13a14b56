"""Level-wise counting of item sets with anti-monotone pruning and minimality."""

from __future__ import annotations

from bisect import bisect_left
from itertools import combinations
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans import costmodel, rules
from ..sources.shared import settled, written
from ..spec import ContrastSpec
from . import bitmaps, localprune
from .encode import CODE_BITS, NULL_ITEM, alive, by_cardinality, dictionary, evaluated, level_one, sums, to_codes, weights


def packed(codes: list[Column]) -> Column:
    """Up to three codes in one long."""
    key = F.lit(0).cast("long")
    for c in codes:
        key = F.shiftleft(key, CODE_BITS).bitwiseOR(c.cast("long"))
    return key


def unpacked(key: Column, n: int) -> list[Column]:
    low = (1 << CODE_BITS) - 1
    return [F.shiftright(key, CODE_BITS * (n - 1 - k)).bitwiseAND(F.lit(low)).cast("int").alias(f"i{k}") for k in range(n)]


def _code(column: int, place: int, spec: ContrastSpec) -> Column:
    return F.element_at("items", place + 1) if spec.options.layout == "row" else F.col(f"k{column}")


def _keys(n: int, spec: ContrastSpec, n_items: int) -> bool:
    """Whether keys are packed."""
    if spec.options.key == "array" or n > 3 or n_items >= 1 << CODE_BITS:
        return False
    return True


def exploded(encoded: DataFrame, subsets: list[tuple[int, ...]], columns: list[int], spec: ContrastSpec, use_long: bool) -> DataFrame:
    """key and weights of every item set over the given column subsets, row by row."""
    place = {c: p for p, c in enumerate(columns)}

    def key(subset: tuple[int, ...]) -> Column:
        codes = [_code(c, place[c], spec) for c in subset]
        there = codes[0] > 0
        for c in codes[1:]:
            there = there & (c > 0)
        return F.when(there, packed(codes) if use_long else F.array(*codes))

    out = None
    for start in range(0, len(subsets), spec.options.sets_per_pass):
        part = encoded.select(F.explode(F.array(*[key(s) for s in subsets[start : start + spec.options.sets_per_pass]])).alias("key"), *weights(spec)).filter("key is not null")
        out = part if out is None else out.unionAll(part)
    return out


def candidates(sets: DataFrame, n: int) -> DataFrame:
    """Item sets of n all of whose subsets of n - 1 are in sets (columns i0, i1, ...)."""
    cols = [f"i{k}" for k in range(n - 1)]
    left = sets.select(*cols)
    right = sets.select(*[F.col(c).alias(f"r_{c}") for c in cols])
    same = F.col(cols[-1]) < F.col(f"r_{cols[-1]}")
    for c in cols[:-1]:
        same = same & (F.col(c) == F.col(f"r_{c}"))
    found = left.join(right, same).select(*cols, F.col(f"r_{cols[-1]}").alias(f"i{n - 1}"))
    for out in range(n - 2):
        kept = [k for k in range(n) if k != out]
        part = sets.select(*[F.col(f"i{p}").alias(f"s{p}") for p in range(n - 1)])
        match = F.lit(True)
        for p, k in enumerate(kept):
            match = match & (F.col(f"i{k}") == F.col(f"s{p}"))
        found = found.join(part, match, "left_semi")
    return found


def count_sets(encoded: DataFrame, subsets: list[tuple[int, ...]], columns: list[int], n: int, spec: ContrastSpec, n_items: int, wanted: DataFrame | None) -> DataFrame:
    """i0.., t<j>, c<j> of the item sets over column subsets; wanted: the candidates (None: all)."""
    if spec.options.local_prune and spec.support > 0:
        return localprune.merged(encoded, subsets, columns, n, spec, wanted)
    use_long = _keys(n, spec, n_items)
    rows = exploded(encoded, subsets, columns, spec, use_long)
    if wanted is not None:
        codes = [F.col(f"i{k}") for k in range(n)]
        keys = wanted.select((packed(codes) if use_long else F.array(*codes)).alias("key"))
        rows = rows.join(keys, "key", "left_semi")  # its size is known, so Spark broadcasts it when small
    counted = rows.groupBy("key").agg(*sums(spec))
    parts = unpacked(F.col("key"), n) if use_long else [F.element_at("key", k + 1).alias(f"i{k}") for k in range(n)]
    return counted.select(*parts, *weights(spec))


def _wanted_subsets(wanted: DataFrame, number: int | None, subsets: list[tuple[int, ...]], n: int, sizes: dict[int, int], columns: list[int]) -> list[tuple[int, ...]]:
    """The column subsets that candidates stand in; candidates that are not held on the driver may stand in all."""
    if number is None:
        return subsets
    ends, total = [], 0
    for c in columns:
        total += sizes[c]
        ends.append(total)
    of = lambda code: columns[bisect_left(ends, code)]
    there = {tuple(of(code) for code in row) for row in wanted.select(*[f"i{k}" for k in range(n)]).collect()}
    return [s for s in subsets if s in there]


def mine(tagged: DataFrame, spec: ContrastSpec, types: list, totals: dict | None = None, item_filter=None) -> DataFrame:
    """All explanations that the spec asks for, as dimensions, ord, mask, counts and scores.

    totals: global sums when they are not those of tagged; item_filter: which (col, value) may be items.
    Results of a level are held on the driver up to driver_rows of the options, else written; of each level
    only what passes or may still grow is kept.
    """
    fixed, most = rules.bound_fds(spec), spec.options.driver_rows
    first, number = settled(level_one(tagged, spec), "level1", most)
    if totals is None:
        row = first.filter("col = -1").first()
        totals = row.asDict() if row else {}
    counts = first.filter("col >= 0")
    if fixed.dropped:
        counts = counts.filter(~F.col("col").isin(sorted(fixed.dropped)))
    if item_filter is not None:
        counts, number = settled(item_filter(counts), "level1", most)
    scored = evaluated(counts, spec, totals)
    results = [_results_one(scored.filter("passes"), spec)]
    if spec.max_order > 1:
        extend = alive(scored, spec) if spec.options.prune_items else (scored.filter("not passes") if spec.minimal else scored)
        items, sizes = dictionary(extend, number is not None)
        columns, n_items = by_cardinality(sizes), sum(sizes.values())
        if len(columns) > 1:
            encoded = written(to_codes(tagged, items, columns, spec, sizes), "encoded")
            sets = None
            for n in range(2, min(spec.max_order, len(columns)) + 1):
                subsets = [s for s in combinations(columns, n) if fixed.allowed(s)]
                wanted = None
                if sets is not None and spec.options.prune_items:
                    wanted, number = settled(candidates(sets, n), "candidates", most)
                    subsets = _wanted_subsets(wanted, number, subsets, n, sizes, columns)
                    if number is None and wanted.isEmpty():
                        break
                if not subsets:
                    break
                counted = _counted(encoded, subsets, columns, n, spec, sizes, n_items, wanted)
                kept = "passes or viable" if spec.options.prune_items else "passes"
                scored, number = settled(evaluated(counted, spec, totals).filter(kept), f"level{n}", most)
                results.append(_results_many(scored.filter("passes"), items, n, spec, n_items))
                sets = alive(scored, spec) if spec.options.prune_items else None
                if sets is not None and n < spec.max_order and sets.isEmpty():
                    break
    if not spec.options.prune_items and spec.minimal:
        results = _only_minimal(results, spec)
    return _decoded(results, spec, types)


def _counted(encoded, subsets, columns, n, spec, sizes, n_items, wanted) -> DataFrame:
    """Column subsets go to bitmaps or to hash aggregation, as options say; the counts are united."""
    if spec.options.bitmap == "off" or not all(c.metric.bitmap_ok for c in spec.compare_by):
        return count_sets(encoded, subsets, columns, n, spec, n_items, wanted)
    ratio = costmodel.ratio_of(encoded.sparkSession, spec.options.bitmap_ratio) if spec.options.bitmap == "cost" else None
    by_bitmap = [s for s in subsets if ratio is None or costmodel.choose(prod(sizes[c] for c in s), ratio)]
    rest = [s for s in subsets if s not in set(by_bitmap)]
    out = []
    if by_bitmap:
        counted = bitmaps.count_itemsets(encoded, by_bitmap, columns, n, spec)
        out.append(counted if wanted is None else counted.join(wanted, [f"i{k}" for k in range(n)], "left_semi"))
    if rest:
        out.append(count_sets(encoded, rest, columns, n, spec, n_items, wanted))
    return out[0] if len(out) == 1 else out[0].unionByName(out[1])


def _results_one(passing: DataFrame, spec: ContrastSpec) -> DataFrame:
    dims = [F.when(F.col("col") == i, F.col("value")).alias(f"o{i}") for i in range(len(spec.on))]
    return passing.select(*dims, F.lit(1).alias("ord"), _bit("col").alias("mask"), *_measures(spec))


def _bit(column: str) -> Column:
    return F.expr(f"shiftleft(1L, {column})")


def _measures(spec: ContrastSpec) -> list[Column]:
    return [F.col("t0").alias("test_count"), F.col("c0").alias("control_count"), *[F.col(f"m_{c.metric.name}").cast("double").alias(c.metric.name) for c in spec.compare_by]]


def _results_many(passing: DataFrame, items: DataFrame, n: int, spec: ContrastSpec, n_items: int) -> DataFrame:
    rows = passing
    for k in range(n):
        side = items.select(F.col("code").alias(f"i{k}"), F.col("col").alias(f"x{k}"), F.col("value").alias(f"y{k}"))
        rows = rows.join(F.broadcast(side) if n_items <= spec.options.broadcast_items else side, f"i{k}")
    dims = [F.coalesce(*[F.when(F.col(f"x{k}") == i, F.col(f"y{k}")) for k in range(n)]).alias(f"o{i}") for i in range(len(spec.on))]
    mask = F.lit(0).cast("long")
    for k in range(n):
        mask = mask.bitwiseOR(_bit(f"x{k}"))
    return rows.select(*dims, F.lit(n).alias("ord"), mask.alias("mask"), *_measures(spec))


def _only_minimal(results: list[DataFrame], spec: ContrastSpec) -> list[DataFrame]:
    """For the unpruned variant: drop what has a proper subset among the results; one anti-join for each subset of columns."""
    out = [results[0]]
    for n, rows in enumerate(results[1:], start=2):
        for smaller in out:
            for mask in [r.mask for r in smaller.select("mask").distinct().collect()]:  # at most one for each column subset
                cols = [i for i in range(len(spec.on)) if mask >> i & 1]
                part = smaller.filter(F.col("mask") == mask).select(*[F.col(f"o{i}").alias(f"p{i}") for i in cols])
                same = F.lit(True)
                for i in cols:
                    same = same & (F.col(f"o{i}") == F.col(f"p{i}"))
                rows = rows.join(part, same, "left_anti")
        out.append(written(rows, "minimal"))
    return out


def _decoded(results: list[DataFrame], spec: ContrastSpec, types: list) -> DataFrame:
    out = results[0]
    for more in results[1:]:
        out = out.unionByName(more)
    value = lambda i: F.when(F.col(f"o{i}") != NULL_ITEM, F.col(f"o{i}")) if spec.null_policy == "value" else F.col(f"o{i}")
    dims = [value(i).cast(types[i]).alias(c) for i, c in enumerate(spec.on)]
    return out.select(*dims, "ord", "mask", "test_count", "control_count", *[c.metric.name for c in spec.compare_by])
