"""Quality classifier: random-indexing word vectors pooled per document, a two-layer network, calibrated probabilities.

Random indexing: every token has a fixed sparse index vector; a token's context vector is the sum of
its neighbours' index vectors over the whole corpus. Tokens share a fixed number of hash buckets, so
vectors stay bounded whatever the vocabulary. A document is two means of its tokens' context vectors,
plain and weighted by rarity. A network with one hidden layer, written in NumPy, learns quality from
those; a temperature fitted on rows it has not seen calibrates its probabilities.

Learning reads labels of learnable rows only, at most max_labels of them (by hash of the id when there
are more); context vectors and token counts cover all texts.

Defined results: null and empty texts are the zero vector and get the network's score for it; without
any label of each kind the score is the share of label 1, or 0.5; labels that are null do not count,
and of several labels of a document the larger counts; repeated rows repeat; empty tables give no
rows; labels, lang, source and doc_id are never inputs of a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import learnable, materialise, ship, table, text_or_empty
from .hashing import TOKEN_CLASSES, chunks, mix64, texts_runs

U = np.uint64
BLOCK = 256


@dataclass(frozen=True)
class Space:
    """Size of the vector space: buckets of tokens, dimensions, places set in an index vector, neighbours on each side."""

    buckets: int = 16384
    dims: int = 64
    places: int = 2
    window: int = 2


def _index_places(space: Space) -> tuple[np.ndarray, np.ndarray]:
    seeds = mix64(np.arange(space.buckets * space.places, dtype=U) + U(1)).reshape(space.buckets, space.places)
    return (seeds % U(space.dims)).astype(np.int64), np.where(seeds >> U(40) & U(1), 1.0, -1.0)


def token_buckets(raws: list[bytes], space: Space) -> tuple[np.ndarray, np.ndarray]:
    hashes, at = texts_runs(raws, TOKEN_CLASSES)
    return (hashes >> U(20)).astype(np.int64) % space.buckets, at


def _accumulate(space: Space):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        place, sign = _index_places(space)
        total = np.zeros(space.buckets * space.dims)
        seen = np.zeros(space.buckets)
        for batch in batches:
            for raws in chunks(batch["text"]):
                ids, at = token_buckets(raws, space)
                owner = np.repeat(np.arange(len(raws)), np.diff(at))
                seen += np.bincount(ids, minlength=space.buckets)
                for step in range(1, space.window + 1):
                    same = owner[step:] == owner[:-step]
                    a, b = ids[:-step][same], ids[step:][same]
                    for centre, near in ((a, b), (b, a)):
                        for j in range(space.places):
                            total += np.bincount(centre * space.dims + place[near, j], sign[near, j], minlength=len(total))
        rows = np.column_stack([total.reshape(space.buckets, space.dims), seen])
        for k in range(0, space.buckets, BLOCK):
            part = rows[k : k + BLOCK]
            if part[:, -1].any():
                yield pd.DataFrame({"block": [k // BLOCK], "sums": [part.astype("<f4").tobytes()]})

    return run


def _add_up(space: Space):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, raw in zip(batch["block"], batch["sums"]):
                part = np.frombuffer(raw, dtype="<f4").astype(np.float64)
                total[block] = total[block] + part if block in total else part
        yield pd.DataFrame({"block": list(total), "sums": [x.astype("<f8").tobytes() for x in total.values()]}, columns=["block", "sums"])

    return run


def context_vectors(docs: DataFrame, space: Space = Space()) -> tuple[np.ndarray, np.ndarray]:
    """Normalised context vector of each bucket, and each bucket's rarity weight; summed over all texts."""
    ship(docs.sparkSession)
    parts = docs.select(text_or_empty().alias("text")).mapInPandas(_accumulate(space), "block int, sums binary")
    total = np.zeros((space.buckets, space.dims + 1))
    for r in parts.repartition("block").mapInPandas(_add_up(space), "block int, sums binary").collect():  # one row a block of buckets
        total[r.block * BLOCK : (r.block + 1) * BLOCK] += np.frombuffer(r.sums, "<f8").reshape(-1, space.dims + 1)
    seen, vectors = total[:, -1], total[:, :-1]
    vectors = vectors / np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-9)
    rarity = 1e-3 / (1e-3 + seen / max(1.0, seen.sum()))
    return vectors.astype(np.float32), rarity.astype(np.float32)


def _pool(vectors: np.ndarray, rarity: np.ndarray, space: Space):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        both = np.hstack([vectors, vectors * rarity[:, None]])
        for batch in batches:
            out = []
            for raws in chunks(batch["text"], 1 << 19):
                ids, at = token_buckets(raws, space)
                n = np.diff(at)
                step = max(1, (1 << 22) // space.buckets)
                for a in range(0, len(raws), step):
                    mine = slice(at[a], at[min(a + step, len(raws))])
                    k = min(step, len(raws) - a)
                    owner = np.repeat(np.arange(k), n[a : a + step])
                    counts = np.bincount(owner * space.buckets + ids[mine], minlength=k * space.buckets).reshape(k, -1).astype(np.float32)
                    weight = np.stack([counts.sum(axis=1), counts @ rarity], axis=1)
                    pooled = counts @ both
                    pooled[:, : space.dims] /= np.maximum(weight[:, :1], 1)
                    pooled[:, space.dims :] /= np.maximum(weight[:, 1:], 1e-6)
                    out += [row.astype("<f4").tobytes() for row in pooled]
            frame = batch.drop(columns="text")
            frame["vector"] = out
            yield frame

    return run


@dataclass
class Network:
    """Standardising, one hidden layer, a sigmoid with a temperature."""

    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh((x - self.mean) / self.scale @ self.w1 + self.b1) @ self.w2 + self.b2

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, hidden: int = 32, epochs: int = 60, rate: float = 3e-3, decay: float = 1e-4, seed: int = 5) -> Network:
    """Adam on cross entropy over four fifths of the rows; the temperature minimises it over the rest."""
    rng = np.random.default_rng(seed)
    x = x.astype(np.float64)
    order = rng.permutation(len(x))
    cut = max(1, len(x) // 5)
    kept, train = order[:cut], order[cut:] if len(x) > 4 else order
    net = Network(x.mean(0), x.std(0) + 1e-6, rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, hidden), float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3))))
    weights = [net.w1, net.b1, net.w2, np.array([net.b2])]
    m, v, t = [np.zeros_like(w) for w in weights], [np.zeros_like(w) for w in weights], 0
    z = (x - net.mean) / net.scale
    for _ in range(epochs):
        rng.shuffle(train)
        for a in range(0, len(train), 256):
            i = train[a : a + 256]
            h = np.tanh(z[i] @ weights[0] + weights[1])
            off = 1 / (1 + np.exp(-np.clip(h @ weights[2] + weights[3][0], -30, 30))) - y[i]
            back = np.outer(off, weights[2]) * (1 - h * h)
            grads = [z[i].T @ back / len(i) + decay * weights[0], back.mean(0), h.T @ off / len(i) + decay * weights[2], np.array([off.mean()])]
            t += 1
            for k, g in enumerate(grads):
                m[k] += 0.1 * (g - m[k])
                v[k] += 0.001 * (g * g - v[k])
                weights[k] -= rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    net.w1, net.b1, net.w2, net.b2 = weights[0], weights[1], weights[2], float(weights[3][0])
    raw, truth = net.logits(x[kept]), y[kept]

    def loss(temp: float) -> float:
        p = np.clip(1 / (1 + np.exp(-np.clip(raw / temp, -30, 30))), 1e-7, 1 - 1e-7)
        return float(-(truth * np.log(p) + (1 - truth) * np.log(1 - p)).mean())

    net.temperature = min(np.exp(np.linspace(-1.5, 2.5, 81)), key=loss)
    return net


def _score(net: Network | float, threshold: float):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = batch.drop(columns="vector")
            if isinstance(net, float):
                out["score"] = np.full(len(batch), net)
            else:
                x = np.frombuffer(b"".join(batch["vector"]), dtype="<f4").reshape(len(batch), -1)
                out["score"] = net.probabilities(x)
            out["predicted"] = (out["score"] >= threshold).astype("int32")
            yield out

    return run


def score_quality(docs: DataFrame, labels: DataFrame, space: Space = Space(), max_labels: int = 20_000, threshold: float = 0.7) -> DataFrame:
    """doc_id, held_out, score and predicted of every row of docs (doc_id, text), learnt from labels (doc_id, quality)."""
    spark = docs.sparkSession
    vectors, rarity = context_vectors(docs, space)
    rows = docs.select("doc_id", (~learnable()).alias("held_out"), text_or_empty().alias("text"))
    pooled = materialise(rows.mapInPandas(_pool(vectors, rarity, space), "doc_id long, held_out boolean, vector binary"), "quality-vectors")
    known = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & learnable()).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    n = known.count()
    if n > max_labels:
        known = known.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(1_000_000 * max_labels / n))
    found = pooled.select("doc_id", "vector").join(known, "doc_id").orderBy("doc_id").collect()  # about max_labels rows
    y = np.array([float(r.quality) for r in found])
    if len(set(y)) == 2:
        x = np.frombuffer(b"".join(bytes(r.vector) for r in found), dtype="<f4").reshape(len(found), -1)
        model: Network | float = fit(x, y)
    else:
        model = float(y.mean()) if len(y) else 0.5
    return pooled.mapInPandas(_score(model, threshold), "doc_id long, held_out boolean, score double, predicted int")


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every document."""
    return score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
