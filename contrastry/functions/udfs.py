"""Functions that run in Python workers; kept apart so that workers import no more than this."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa


def doubled(x: pd.Series) -> pd.Series:
    return x * 2


def spread(x: pd.Series) -> float:
    return float(x.max() - x.min())


def sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        size = b.column("p_size").to_pylist()
        yield pa.RecordBatch.from_pydict({"p_partkey": b.column("p_partkey"), "size_band": pa.array([None if v is None else v // 10 for v in size], pa.int64())})


class ContrastItems:
    """Single items and pairs of up to three values, as text."""

    def eval(self, brand: str, kind: str, size: int):
        items = [f"brand={brand}", f"type={kind}", f"band={size // 10}"]
        for i, x in enumerate(items):
            yield x, 1
            for y in items[i + 1 :]:
                yield f"{x}|{y}", 2
