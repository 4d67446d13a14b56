"""Vectorised 64-bit hashes of runs of bytes and of sequences of runs, for NumPy batches of whole texts."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np

U = np.uint64
_BASE = U(0x9E3779B97F4A7C15 & ~7 | 5)
_INVERSE = U(pow(int(_BASE), -1, 2**64))
_BYTE = np.random.default_rng(20240101).integers(1, 2**63, 256, dtype=np.uint64) * U(2) + U(1)
#: Odd multipliers by position in a sequence of runs.
_PLACE = np.random.default_rng(20240102).integers(1, 2**63, 16, dtype=np.uint64) * U(2) + U(1)

#: Class 0 separates runs: blank and the controls tab to carriage return.
WORD_CLASSES = np.ones(256, dtype=np.uint8)
WORD_CLASSES[[0x20, *range(0x09, 0x0E)]] = 0
#: Class 1: letters, digits, bytes above ASCII; class 2: other visible ASCII.
TOKEN_CLASSES = np.array([0 if c <= 32 or c == 127 else 1 if c > 127 or chr(c).isalnum() else 2 for c in range(256)], dtype=np.uint8)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


@lru_cache(maxsize=2)
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(size, _BASE), np.full(size, _INVERSE)
    up[0] = down[0] = 1
    return np.cumprod(up), np.cumprod(down)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser that spreads all bits."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def run_hashes(data: np.ndarray, classes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start offsets and hashes of the maximal runs of one class other than 0."""
    kind = classes[data]
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, U)
    edge = np.flatnonzero(np.diff(kind, prepend=np.uint8(0), append=np.uint8(0)))
    if not len(edge):
        return np.zeros(0, np.int64), np.zeros(0, U)
    first = edge[:-1]
    inside = kind[first] != 0
    start, end = first[inside], edge[1:][inside]
    size = 1 << max(19, int(len(data)).bit_length())
    up, down = _powers(size)
    total = np.zeros(len(data) + 1, dtype=U)
    np.cumsum(_BYTE[data] * up[: len(data)], out=total[1:])
    return start, mix64((total[end] - total[start]) * down[start] + (end - start).astype(U))


def chunks(texts: Iterable[str], most: int = 1 << 18) -> Iterator[list[bytes]]:
    """UTF-8 texts in lists of about so many bytes; a longer text is a list of its own."""
    held, size = [], 0
    for t in texts:
        raw = t.encode("utf-8", "surrogatepass")
        if held and size + len(raw) > most:
            yield held
            held, size = [], 0
        held.append(raw)
        size += len(raw) + 1
    if held:
        yield held


def texts_runs(raws: list[bytes], classes: np.ndarray, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of the texts, and offsets of each text's runs among them (one more than texts)."""
    data = np.frombuffer(b"\n".join(raws), dtype=np.uint8)
    data = LOWER[data] if lower else data
    start, hashes = run_hashes(data, classes)
    bounds = np.cumsum([0] + [len(r) + 1 for r in raws])
    return hashes, np.searchsorted(start, bounds)


def shingle_sets(raws: list[bytes], width: int, lower: bool = True) -> Iterator[np.ndarray]:
    """Sorted distinct hashes of each text's word shingles; a text with fewer words has its whole sequence as one."""
    words, at = texts_runs(raws, WORD_CLASSES, lower)
    grams = np.zeros(0, U)
    if len(words) >= width:
        n = len(words) - width + 1
        grams = sum((words[j : j + n] * _PLACE[j] for j in range(width)), np.zeros(n, U))
        grams = mix64(grams + U(width))
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        if b - a >= width:
            yield np.unique(grams[a : b - width + 1])
        elif b > a:
            short = np.zeros(1, U)
            for j in range(b - a):
                short += words[a + j : a + j + 1] * _PLACE[j]
            yield mix64(short + U(b - a))
        else:
            yield np.zeros(0, U)
