"""Language identification with hyperdimensional profiles.

Every letter has a random vector of +1 and -1. A letter trigram is bound by multiplying its letters'
vectors, rotated by their place; a text is the bundle (sum) of its trigrams, a language prototype the
bundle of its learnable texts, and a text gets the language whose prototype has the largest cosine.
Bundling is linear, so prototypes come from trigram counts by language, summed where the texts are.

Letters are lower-cased; a to z are symbols of their own, other letters share 37 symbols by code
point, everything else is a boundary. What is gathered is bounded by languages times trigrams.

Defined results: null texts and texts without a letter are 'und' with score 0, as are all when
nothing can be learnt; ties go to the first language in code-point order; repeated rows repeat;
empty tables give no rows; columns other than doc_id, text and lang are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import learnable, ship, table, text_or_empty

SYMBOLS, GRAMS = 64, 64**3
UNKNOWN = "und"
#: Name of the answer before it is taken apart.
_ANSWER = "answer_of_language"


@lru_cache(maxsize=1)
def _symbol_of() -> np.ndarray:
    table_ = np.zeros(0x110000, dtype=np.uint8)
    for c in range(128, 0x110000):
        if chr(c).isalpha():
            table_[c] = 27 + c % 37
    for i, c in enumerate("abcdefghijklmnopqrstuvwxyz"):
        table_[ord(c)] = table_[ord(c.upper())] = i + 1
    return table_


@lru_cache(maxsize=2)
def _letters(dims: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).choice(np.array([-1, 1], dtype=np.float32), (SYMBOLS, dims))


def gram_vectors(grams: np.ndarray, dims: int, seed: int) -> np.ndarray:
    """Bound vectors of trigrams given by number."""
    letters = _letters(dims, seed)
    return np.roll(letters, 2, axis=1)[grams // 4096] * np.roll(letters, 1, axis=1)[grams // 64 % 64] * letters[grams % 64]


def _pieces(texts: list[str], most: int = 250_000) -> Iterator[list[str]]:
    held, size = [], 0
    for t in texts:
        if held and size + len(t) > most:
            yield held
            held, size = [], 0
        held.append(t)
        size += len(t)
    if held:
        yield held


def trigrams(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Trigram numbers of all texts, each one's text, and whether each text has a letter; no trigram spans texts."""
    padded = [f"  {t.lower()}  " for t in texts]
    sizes = np.array([len(p) for p in padded])
    codes = _symbol_of()[np.frombuffer("".join(padded).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)].astype(np.int32)
    owner = np.repeat(np.arange(len(texts)), sizes)
    grams = codes[:-2] * 4096 + codes[1:-1] * 64 + codes[2:]
    good = (owner[:-2] == owner[2:]) & (grams > 0)
    return grams[good], owner[:-2][good], np.bincount(owner, codes > 0, len(texts)) > 0


def _count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    total: dict[str, np.ndarray] = {}
    for batch in batches:
        for lang, rows in batch.groupby("lang"):
            mine = total.setdefault(lang, np.zeros(GRAMS, dtype=np.int64))
            for piece in _pieces(rows["text"].tolist()):
                mine += np.bincount(trigrams(piece)[0], minlength=GRAMS)
    for lang, counts in total.items():
        grams = np.flatnonzero(counts)
        yield pd.DataFrame({"lang": lang, "gram": grams.astype("int32"), "n": counts[grams]})


class Profiles:
    """Prototypes by language."""

    def __init__(self, langs: list[str], prototypes: np.ndarray, dims: int, seed: int):
        self.langs, self.prototypes, self.dims, self.seed = langs, prototypes, dims, seed

    def cosines(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Cosine of each text with each prototype; whether the text has a letter."""
        grams, owner, letter = trigrams(texts)
        seen = np.flatnonzero(np.bincount(grams, minlength=GRAMS))
        place = np.zeros(GRAMS, dtype=np.int64)
        place[seen] = np.arange(len(seen))
        vectors = np.zeros((len(texts), self.dims), dtype=np.float32)
        step = max(1, 1_000_000 // max(1, len(seen)))
        bound = gram_vectors(seen, self.dims, self.seed)
        for a in range(0, len(texts), step):
            lo, hi = np.searchsorted(owner, [a, a + step])
            n = min(step, len(texts) - a)
            counts = np.bincount((owner[lo:hi] - a) * len(seen) + place[grams[lo:hi]], minlength=n * len(seen)).reshape(n, len(seen))
            vectors[a : a + n] = counts.astype(np.float32) @ bound
        norm = np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-9)
        return (vectors / norm) @ self.prototypes.T, letter


def learn(docs: DataFrame, dims: int = 512, seed: int = 7) -> Profiles:
    """Prototypes from all learnable rows of docs (doc_id, text, lang)."""
    ship(docs.sparkSession)
    rows = docs.filter(learnable() & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("text", "lang")
    counts = rows.mapInPandas(_count, "lang string, gram int, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    found = counts.collect()  # at most languages x 64^3 numbers, whatever the corpus
    langs = sorted({r.lang for r in found})
    prototypes = np.zeros((len(langs), dims), dtype=np.float64)
    for i, lang in enumerate(langs):
        grams, n = np.array([(r.gram, r.n) for r in found if r.lang == lang]).T
        for a in range(0, len(grams), 8192):
            prototypes[i] += n[a : a + 8192] @ gram_vectors(grams[a : a + 8192], dims, seed)
    prototypes /= np.maximum(np.linalg.norm(prototypes, axis=1, keepdims=True), 1e-9)
    return Profiles(langs, prototypes.astype(np.float32), dims, seed)


def _predict(profiles: Profiles, sharpness: float):
    def predict(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for texts in batches:
            langs, scores = [], []
            for piece in _pieces(texts.tolist()):
                if not profiles.langs:
                    langs += [UNKNOWN] * len(piece)
                    scores += [0.0] * len(piece)
                    continue
                cos, letter = profiles.cosines(piece)
                odds = np.exp(sharpness * (cos - cos.max(axis=1, keepdims=True)))
                langs += [profiles.langs[i] if x else UNKNOWN for i, x in zip(cos.argmax(axis=1), letter)]
                scores += [float(o) if x else 0.0 for o, x in zip((odds / odds.sum(axis=1, keepdims=True)).max(axis=1), letter)]
            yield pd.DataFrame({"lang_pred": pd.Series(langs, dtype="object"), "score": pd.Series(scores, dtype="float64")})

    return predict


def predict(docs: DataFrame, profiles: Profiles, sharpness: float = 20.0, keep: list[str] | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every row of docs; score is a soft maximum over cosines. keep: columns of docs to return in place of doc_id and held_out.

    Only the text goes to Python, once, and only the answer comes back; what is kept stays in the JVM.
    """
    plain = [F.col("doc_id"), (~learnable()).alias("held_out")] if keep is None else [F.col(c) for c in keep]
    # Said to be nondeterministic, so that a filter on the answer does not ask for it a second time.
    ask = F.pandas_udf(_predict(profiles, sharpness), "lang_pred string, score double").asNondeterministic()
    rows = docs.select(*plain, ask(text_or_empty()).alias(_ANSWER))
    return rows.select(*[c for c in rows.columns if c != _ANSWER], f"{_ANSWER}.lang_pred", f"{_ANSWER}.score")


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The language of every document, by prototypes of the learnable ones."""
    docs = table(spark, sf_dir, "documents")
    return predict(docs, learn(docs))
