"""Two-pass prune before the merge: item sets that reach the support somewhere are united, then only their counts are merged.

Pass one stays where the rows are: each task counts the item sets of its rows in NumPy and writes
entries of one segment (all its rows, or as many as keep its table bounded) with a mark for those that
reach the share theta of the segment's own test rows. No row is exchanged before these local counts
are written. Pass two unites the marked item sets and merges only their entries.

The one bound: if an item set stays below theta times the segment's test rows in every segment, its sum stays
below theta times the sum of these, which is at most the number of test rows; so what is dropped can
not reach the support. Metrics that need the support on both sides mark the control side likewise,
and an item set must be marked on each side by some segment.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import ship, written
from ..spec import ContrastSpec
from .encode import sums, weights, x_type

CODE_BITS = 21
#: Entries that a task holds before it closes a segment.
SEGMENT_ENTRIES = 200_000


def _grouped(keys: np.ndarray, sides: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
    """Distinct keys (a row each) and the sums of each weight."""
    if keys.shape[1] <= 3:
        packed = np.zeros(len(keys), np.int64)
        for k in range(keys.shape[1]):
            packed = packed << CODE_BITS | keys[:, k]
        found, at = np.unique(packed, return_inverse=True)
        low = (1 << CODE_BITS) - 1
        found = np.column_stack([found >> CODE_BITS * (keys.shape[1] - 1 - k) & low for k in range(keys.shape[1])])
    else:
        found, at = np.unique(keys, axis=0, return_inverse=True)
    at = at.ravel()
    return found, [np.bincount(at, x, len(found)).astype(x.dtype) for x in sides]


def _count(subsets: list[tuple[int, ...]], columns: list[int], n: int, names: list[str], theta: float, row_layout: bool, most: int):
    place = {c: i for i, c in enumerate(columns)}
    out_names = [*[f"i{k}" for k in range(n)], *names, "over_t", "over_c"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows_t, rows_c = None, 0, 0

        def segment() -> pa.RecordBatch:
            keys, sides = held
            over = [(x >= theta * total) & (x > 0) for x, total in ((sides[0], rows_t), (sides[1], rows_c))]
            arrays = [pa.array(keys[:, k].astype(np.int32)) for k in range(n)] + [pa.array(x) for x in sides] + [pa.array(x) for x in over]
            return pa.RecordBatch.from_arrays(arrays, names=out_names)

        for batch in batches:
            if row_layout:
                codes = batch.column("items").flatten().to_numpy().reshape(-1, len(columns))
                column = {c: codes[:, place[c]] for c in columns}
            else:
                column = {c: batch.column(f"k{c}").to_numpy() for c in columns}
            sides = [batch.column(w).to_numpy(zero_copy_only=False) for w in names]
            rows_t, rows_c = rows_t + int(sides[0].sum()), rows_c + int(sides[1].sum())
            for s in subsets:
                keys = np.column_stack([column[c] for c in s]).astype(np.int64)
                there = (keys > 0).all(axis=1)
                if there.any():
                    found = _grouped(keys[there], [x[there] for x in sides])
                    held = found if held is None else _grouped(np.concatenate([held[0], found[0]]), [np.concatenate(x) for x in zip(held[1], found[1])])
            if held is not None and len(held[0]) > most:
                yield segment()
                held, rows_t, rows_c = None, 0, 0
        if held is not None:
            yield segment()

    return run


def local_counts(encoded: DataFrame, subsets: list[tuple[int, ...]], columns: list[int], n: int, spec: ContrastSpec, most: int = SEGMENT_ENTRIES) -> DataFrame:
    """i0.., sums and the marks over_t and over_c of each segment's item sets; nothing is exchanged."""
    ship(encoded.sparkSession)
    names = weights(spec)
    types = [x_type(a) for a in spec.aggs for _ in "tc"]
    schema = ", ".join([f"i{k} int" for k in range(n)] + [f"{w} {t}" for w, t in zip(names, types)] + ["over_t boolean", "over_c boolean"])
    return encoded.mapInArrow(_count(subsets, columns, n, names, spec.support, spec.options.layout == "row", most), schema)


def merged(encoded: DataFrame, subsets: list[tuple[int, ...]], columns: list[int], n: int, spec: ContrastSpec, wanted: DataFrame | None) -> DataFrame:
    """i0.. and sums of every item set over the column subsets (of wanted, if given) that can reach the support."""
    local = written(local_counts(encoded, subsets, columns, n, spec), "local")
    codes = [f"i{k}" for k in range(n)]
    kept = kept_sets(local, n, spec)
    if wanted is not None:
        kept = kept.join(wanted, codes, "left_semi")
    return local.join(kept, codes, "left_semi").groupBy(*codes).agg(*sums(spec))


def kept_sets(local: DataFrame, n: int, spec: ContrastSpec) -> DataFrame:
    """The item sets that some segment marks (on each side, if a metric needs both)."""
    codes = [f"i{k}" for k in range(n)]
    if any(c.metric.prune is not None for c in spec.compare_by):
        marks = local.filter("over_t or over_c").groupBy(*codes).agg(F.max("over_t").alias("t"), F.max("over_c").alias("c"))
        return marks.filter("t and c").select(*codes)
    return local.filter("over_t").select(*codes).distinct()


def pruned_share(local: DataFrame, n: int, spec: ContrastSpec) -> DataFrame:
    """entries: local entries there are; merged: those that the second pass still exchanges."""
    codes = [f"i{k}" for k in range(n)]
    kept = kept_sets(local, n, spec).withColumn("kept", F.lit(1))
    return local.join(kept, codes, "left").agg(F.count(F.lit(1)).alias("entries"), F.count("kept").alias("merged"))
