"""Byte-level BPE encoding and decoding as a monoid reduced up a tree.

A segment of text with its tokens is a monoid element. A text is halved until pieces are short, pieces
are encoded, and neighbours are joined: a window around the boundary is encoded anew and replaces the
tokens it covers. The window must begin and end where the pre-tokeniser always cuts, whatever stands
around: between a character that is not white space and white space that follows it. No match of the
pattern spans such a place, its only lookahead sees what follows white space, and merges stay within
a match; so tokens outside a window that is bounded by two such places cannot change. While a side
has no such place the window doubles, up to the whole segment. Decoding concatenates bytes up the
same tree.

Defined results: null and empty texts have no tokens and decode to no bytes; texts of any length are
whole; repeated rows repeat; empty tables give no rows; only doc_id and text are read.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from contrastry import _tokenizer_assets
import tiktoken
from pyspark.sql import DataFrame, SparkSession

from .common import ship, table, text_or_empty

ENCODED = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
VOCABULARY = "byte_bpe_multi_50k.tiktoken"


class TreeCoder:
    """Encoder and decoder over a rank file."""

    def __init__(self, ranks_path: str, pattern: str = _tokenizer_assets.PATTERN, leaf_chars: int = 256, window_chars: int = 32):
        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.base = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.leaf_chars, self.window_chars = leaf_chars, window_chars
        self.length = np.zeros(max(ranks.values()) + 1, dtype=np.int64)
        for piece, i in ranks.items():
            self.length[i] = len(piece)

    def encode(self, text: str) -> list[int]:
        return self._encode(text, 0, len(text))

    def _encode(self, text: str, start: int, end: int) -> list[int]:
        if end - start <= self.leaf_chars:
            return self.base.encode_ordinary(text[start:end])
        mid = (start + end) // 2
        return self._join(text, start, mid, end, self._encode(text, start, mid), self._encode(text, mid, end))

    def _join(self, text: str, start: int, mid: int, end: int, left: list[int], right: list[int]) -> list[int]:
        a, b = self._cut_before(text, start, mid), self._cut_after(text, mid, end)
        keep, skip = self._covering(left, text, a, mid, True), self._covering(right, text, mid, b, False)
        return left[: len(left) - keep] + self.base.encode_ordinary(text[a:b]) + right[skip:]

    def _cut_before(self, text: str, start: int, mid: int) -> int:
        """The last sure cut before mid, or start."""
        low, width = mid, self.window_chars
        while low > start:
            high, low = low, max(start, mid - width)
            for i in range(min(high, mid - 1), low, -1):
                if text[i].isspace() and not text[i - 1].isspace() and _plain(text[i]) and _plain(text[i - 1]):
                    return i
            width *= 2
        return start

    def _cut_after(self, text: str, mid: int, end: int) -> int:
        """The first sure cut after mid whose left neighbour also lies after mid, or end."""
        high, width = mid, self.window_chars
        while high < end:
            low, high = high, min(end, mid + width)
            for i in range(max(low, mid + 1), high):
                if text[i].isspace() and not text[i - 1].isspace() and _plain(text[i]) and _plain(text[i - 1]):
                    return i
            width *= 2
        return end

    def _covering(self, tokens: list[int], text: str, a: int, b: int, from_end: bool) -> int:
        """How many tokens at one end of a segment make up text[a:b]."""
        want, n = len(text[a:b].encode()), 0
        for t in reversed(tokens) if from_end else tokens:
            if want <= 0:
                break
            want -= int(self.length[t])
            n += 1
        if want:
            raise AssertionError("a window does not begin and end between tokens")
        return n

    def decode(self, ids: list[int], leaf_ids: int = 64) -> bytes:
        if len(ids) <= leaf_ids:
            return self.base.decode_bytes(ids)
        mid = len(ids) // 2
        return self.decode(ids[:mid], leaf_ids) + self.decode(ids[mid:], leaf_ids)


def _plain(c: str) -> bool:
    """Whether str.isspace and the pattern's white-space class surely agree on the character: separators U+001C to U+001F are space to one only."""
    return not "\x1c" <= c <= "\x1f"


@lru_cache(maxsize=2)
def coder(ranks_path: str) -> TreeCoder:
    return TreeCoder(ranks_path)


def _encode_all(ranks_path: str | None, vocabulary: str):
    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        c = coder(ranks_path or _tokenizer_assets.path(vocabulary))
        for batch in batches:
            rows = []
            for text in batch["text"]:
                ids = c.encode(text)
                rows.append((len(ids), hashlib.sha256(np.asarray(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256(c.decode(ids)).hexdigest()))
            out = pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256"])
            out.insert(0, "doc_id", batch["doc_id"].astype("Int64").to_numpy())
            yield out

    return encode


def _ids(ranks_path: str | None, vocabulary: str):
    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        c = coder(ranks_path or _tokenizer_assets.path(vocabulary))
        for batch in batches:
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "ids": [c.encode(t) for t in batch["text"]]})

    return encode


def encode_documents(docs: DataFrame, ranks_path: str | None = None, vocabulary: str = VOCABULARY) -> DataFrame:
    """doc_id and ids (array of int) of every text; ranks_path is opened on the executors, by default the installed file."""
    ship(docs.sparkSession)
    return docs.select("doc_id", text_or_empty().alias("text")).mapInPandas(_ids(ranks_path, vocabulary), "doc_id long, ids array<int>")


def digest_documents(docs: DataFrame, ranks_path: str | None = None, vocabulary: str = VOCABULARY) -> DataFrame:
    """doc_id, n_tokens and SHA-256 of ids and of the decoded bytes of every text."""
    ship(docs.sparkSession)
    return docs.select("doc_id", text_or_empty().alias("text")).mapInPandas(_encode_all(ranks_path, vocabulary), ENCODED)


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded bytes of all documents."""
    return digest_documents(table(spark, sf_dir, "documents"))
