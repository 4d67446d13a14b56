"""Mixing sources to target weights by cube-method balanced sampling.

Every source gets a target number of words. A document is taken a whole number of times: the integer
part of target / source size for all, and once more for a balanced sample whose inclusion
probability is the fraction that is left. The sample comes from the flight phase of the cube method:
probabilities move through the null space of two constraints (number of documents, number of words)
until at most two of them are not 0 or 1; those land so that the word total is nearest.

Sources are cut into blocks of bounded size, blocks fly on their own, and the at most two units that
each leaves open fly again together with those of other blocks, until one block a source is left.
A source with a third of all rows thus is many blocks, and no task sees more than one at a time.

Defined results: null text has size 0; a null source is a source of its own, last in order; repeated
rows are separate units, null ids too, which are dealt over blocks by their places; documents of size 0 take 0 words; an empty table gives no rows; only
doc_id, text and source are read, so other columns do not matter.
"""

from __future__ import annotations

import math
from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD, materialise, ship, table, text_mark, text_or_empty, with_places

EPS = 1e-9
UNITS = "doc_id long, mark long, place_file string, place_row long, size long, source_key string, has_source boolean, pi double, open boolean"
UNIT = ["doc_id", "mark", "place_file", "place_row", "size"]


def share_out(sizes: list[tuple[str | None, int]], share: float = 1.5, weights: tuple[int, ...] = (3, 1, 2), cap: float = 2.0) -> dict[str | None, float]:
    """Targets by source: weights repeat in code-point order (null last); what exceeds cap times a source's size is shared again by weight."""
    order = sorted(sizes, key=lambda x: (x[0] is None, x[0] or ""))
    weight = {s: weights[i % len(weights)] for i, (s, _) in enumerate(order)}
    size = dict(order)
    left, free, target = share * sum(size.values()), [s for s, _ in order], dict.fromkeys(size, 0.0)
    while free:
        unit = left / sum(weight[s] for s in free)
        full = [s for s in free if weight[s] * unit > cap * size[s]]
        if not full:
            target.update({s: weight[s] * unit for s in free})
            break
        for s in full:
            target[s] = cap * size[s]
            left -= target[s]
        free = [s for s in free if s not in set(full)]
    return target


def _null_vector(sizes: tuple[float, float, float]) -> tuple[float, float, float]:
    a, b, c = sizes
    v = (c - b, a - c, b - a)
    return v if any(v) else (1.0, -1.0, 0.0)


def flight(p: np.ndarray, size: np.ndarray, draws: np.ndarray) -> np.ndarray:
    """Move p until at most two entries are strictly between 0 and 1, keeping sum(p) and sum(p * size) fixed."""
    p = p.astype(float).tolist()
    size, draws = size.astype(float).tolist(), draws.tolist()
    window: list[int] = []
    for nxt in range(len(p)):
        if EPS < p[nxt] < 1 - EPS:
            window.append(nxt)
        while len(window) == 3:
            v = _null_vector((size[window[0]], size[window[1]], size[window[2]]))
            up = down = math.inf
            for i, x in zip(window, v):
                if x > 0:
                    up, down = min(up, (1 - p[i]) / x), min(down, p[i] / x)
                elif x < 0:
                    up, down = min(up, p[i] / -x), min(down, (1 - p[i]) / -x)
            step = up if draws[nxt] * (up + down) < down else -down
            for i, x in zip(window, v):
                p[i] += step * x
                p[i] = 0.0 if p[i] <= EPS else 1.0 if p[i] >= 1 - EPS else p[i]
            left = [i for i in window if 0 < p[i] < 1]
            if len(left) == 3:  # rounding left the unit that should have stopped a hair away from its bound
                i = min(left, key=lambda j: min(p[j], 1 - p[j]))
                p[i] = float(round(p[i]))
                left.remove(i)
            window = left
    return np.array(p)


def land(p: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Set the few open entries to 0 or 1 so that the word total, then the document total, is nearest."""
    openx = [i for i in range(len(p)) if 0 < p[i] < 1]
    best = None
    for choice in range(2 ** len(openx)):
        bits = [choice >> j & 1 for j in range(len(openx))]
        off = (abs(sum((b - p[i]) * size[i] for b, i in zip(bits, openx))), abs(sum(b - p[i] for b, i in zip(bits, openx))), choice)
        if best is None or off < best[0]:
            best = (off, bits)
    out = p.copy()
    out[openx] = best[1] if best else []
    return out


def _fly(last: bool, seed: int):
    def block(units: pd.DataFrame) -> pd.DataFrame:
        ids = units["doc_id"].fillna(-1).to_numpy("int64").view("uint64")
        mixed = (ids + np.uint64(seed)) * np.uint64(0x9E3779B97F4A7C15)
        mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        mixed ^= mixed >> np.uint64(32)
        # Large documents first: what stays open at the end of a block is small.
        units = units.iloc[np.lexsort((units["place_row"].to_numpy(), units["mark"].to_numpy(), ids, mixed, -units["size"].to_numpy()))].copy()
        size = units["size"].to_numpy(float)
        draws = np.random.default_rng([seed, int(np.bitwise_xor.reduce(mixed)) if len(mixed) else 0]).random(len(mixed))
        p = flight(units["pi"].to_numpy(), size, draws)
        p = land(p, size) if last else p
        units["pi"], units["open"] = p, (p > 0) & (p < 1)
        return units[[*UNIT, "source_key", "has_source", "pi", "open"]]

    return block


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, mark of the text, place, size and source of each row; the text goes no further than the scan."""
    placed = with_places(docs.select("doc_id", "text", "source"), "mix-rows") if not {"place_file", "place_row"} <= set(docs.columns) else docs
    return placed.select(F.col("doc_id").cast("long").alias("doc_id"), text_mark().alias("mark"), "place_file", "place_row", F.regexp_count(text_or_empty(), F.lit(WORD)).cast("long").alias("size"), F.coalesce("source", F.lit("")).alias("source_key"), F.col("source").isNotNull().alias("has_source"))


def mix(docs: DataFrame, share: float = 1.5, weights: Iterable[int] = (3, 1, 2), cap: float = 2.0, block_rows: int = 512, seed: int = 17, max_sources: int = 1_000_000) -> DataFrame:
    """doc_id, place (with_places), size, source, source_size, target, copies and taken of every row of docs (doc_id, text, source; places if docs has them)."""
    spark = docs.sparkSession
    ship(spark)
    units = materialise(sized(docs), "mix-units")
    key = ["source_key", "has_source"]
    sources = units.groupBy(*key).agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n")).limit(max_sources + 1).collect()
    if len(sources) > max_sources:
        raise ValueError("more sources than max_sources; their table is held on the driver")
    target = share_out([(r.source_key if r.has_source else None, r.source_size) for r in sources], share, tuple(weights), cap)
    plan, blocks = [], {}
    for r in sources:
        t = target[r.source_key if r.has_source else None]
        times = t / r.source_size if r.source_size else 0.0
        whole = math.floor(times + EPS)
        blocks[r.source_key, r.has_source] = -(-r.n // block_rows)
        plan.append((r.source_key, r.has_source, r.source_size, float(t), whole, max(0.0, times - whole)))
    rates = spark.createDataFrame(plan, "source_key string, has_source boolean, source_size long, target double, whole int, rate double")

    def with_rates(df: DataFrame) -> DataFrame:
        return df.join(F.broadcast(rates), key)  # at most max_sources rows, checked above

    def dealt(df: DataFrame) -> DataFrame:
        counts = spark.createDataFrame([(*k, n) for k, n in blocks.items()] or [("", False, 1)], "source_key string, has_source boolean, n_blocks int")
        return df.join(F.broadcast(counts), key).withColumn("block", F.pmod(F.xxhash64("doc_id", "mark", F.when(F.col("doc_id").isNull(), F.col("place_row")), F.lit(seed)), F.col("n_blocks"))).drop("n_blocks")

    flown = with_rates(units).select(*UNIT, *key, F.col("rate").alias("pi"), ((F.col("rate") > EPS) & (F.col("rate") < 1 - EPS)).alias("open"))
    done = [flown.filter(~F.col("open")).withColumn("pi", F.round("pi"))]
    flown, level = flown.filter("open"), 0
    while sources:
        last = max(blocks.values()) == 1
        level += 1
        out = dealt(flown).groupBy(*key, "block").applyInPandas(_fly(last, seed + level), UNITS)
        out = materialise(out, f"mix-flight{level}")
        done.append(out.filter(~F.col("open")))
        if last:
            break
        flown = out.filter("open")
        blocks = {k: -(-2 * n // block_rows) for k, n in blocks.items()}
    chosen = done[0]
    for more in done[1:]:
        chosen = chosen.unionByName(more)
    copies = F.col("whole").cast("long") + F.round("pi").cast("long")
    return with_rates(chosen.drop("open")).select("doc_id", "place_file", "place_row", "size", F.when(F.col("has_source"), F.col("source_key")).alias("source"), "source_size", "target", copies.alias("copies"), (copies * F.col("size")).alias("taken"))


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs, each as often as the mix takes it; rows are told apart by their places, so null and repeated ids are rows like others."""
    placed = with_places(docs, "mix-rows")
    copies = mix(placed, **options).filter("copies > 0").select("place_file", "place_row", "copies")
    every = placed.join(copies, ["place_file", "place_row"]).select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("mix_copy_number"))
    return every.select(*docs.columns)


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mix of all documents: 150 % of their words, sources weighing 3, 1, 2 in turn, none above twice its size."""
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "source", "copies")
