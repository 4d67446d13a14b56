"""Counting by bitmaps: in each Arrow batch a bitmap for every value and side, intersections, population counts; counts of batches add up."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import ship
from ..spec import ContrastSpec


def _bits(flags: np.ndarray) -> np.ndarray:
    packed = np.packbits(flags)
    return np.pad(packed, (0, -len(packed) % 8)).view(np.uint64)


def _planes(weight: np.ndarray) -> list[np.ndarray]:
    """Bit planes of a non-negative weight, so that rows that stand for several count in full."""
    most = int(weight.max()) if len(weight) else 0
    return [_bits((weight >> k & 1).astype(bool)) for k in range(most.bit_length())]


def _count(subsets: list[tuple[int, ...]], columns: list[int], n: int, row_layout: bool):
    place = {c: i for i, c in enumerate(columns)}

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            codes = np.stack(batch["items"].to_list()) if row_layout else None
            column = {c: codes[:, place[c]] if row_layout else batch[f"k{c}"].to_numpy() for s in subsets for c in s}
            maps = {c: {v: _bits(x == v) for v in np.unique(x) if v} for c, x in column.items()}
            sides = [_planes(batch[w].to_numpy()) for w in ("t0", "c0")]
            rows = []
            for s in subsets:
                for values in product(*[maps[c].items() for c in s]):
                    both = values[0][1]
                    for _, m in values[1:]:
                        both = both & m
                    if not both.any():
                        continue
                    n_t, n_c = (sum(int(np.bitwise_count(both & p).sum()) << k for k, p in enumerate(planes)) for planes in sides)
                    if n_t or n_c:
                        rows.append((*[int(v) for v, _ in values], n_t, n_c))
            yield pd.DataFrame(rows, columns=[*[f"i{k}" for k in range(n)], "t0", "c0"])

    return run


def count_itemsets(encoded: DataFrame, subsets: list[tuple[int, ...]], columns: list[int], n: int, spec: ContrastSpec) -> DataFrame:
    """i0.., t0, c0 of all item sets over the column subsets."""
    ship(encoded.sparkSession)
    codes = [f"i{k}" for k in range(n)]
    schema = ", ".join(f"{c} int" for c in codes) + ", t0 long, c0 long"
    counted = encoded.mapInPandas(_count(subsets, columns, n, spec.options.layout == "row"), schema)
    return counted.groupBy(*codes).agg(F.sum("t0").alias("t0"), F.sum("c0").alias("c0"))
