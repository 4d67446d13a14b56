"""Canonical exact digest of documents.

A text is normalised (NFKC), case-folded, its white space folded to single blanks, and digested to
128 bits with xxh3. Documents with one digest form a bucket; inside buckets of two or more the
canonical texts themselves are compared, so a collision of digests splits a bucket (its later classes
get the suffix -1, -2, ... in order of their smallest doc_id). Rows of one text are reduced before
they are shuffled, so a bucket with a third of all rows is one row a task.

For the edited texts every document needs the one before it in doc_id order. Documents are
range-partitioned by doc_id and walked in order with one row of look-ahead; only the first and last
row of each partition meet their neighbours in a second small step.

Defined results: null text is the empty text, with its own fingerprint; with one row the next
document is the row itself; rows with equal doc_id are walked in order of their text; a null doc_id
comes last; empty tables give no rows; columns other than doc_id and text are not read.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections.abc import Iterator

import pandas as pd
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialise, ship, small_batches, table, text_or_empty

FIELDS = ["n_chars", "edited_sha256", "digest", "edited_digest", "near_edited", "near_next"]
WALKED = "kind string, part int, doc_id long, text string, n_chars long, edited_sha256 string, digest string, edited_digest string, near_edited double, near_next double"
#: Up to so many ids of documents in shared buckets are broadcast; more are joined by a shuffle.
BROADCAST_IDS = 1_000_000


def canonical(text: str) -> str:
    """The form under which two texts count as equal."""
    folded = text.lower() if text.isascii() else unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text).casefold())
    return " ".join(folded.split())


def digest(canon: str) -> str:
    return xxhash.xxh3_128_hexdigest(canon.encode())


def edited(text: str, following: str) -> str:
    """The text with its last third replaced by as much of the start of the following one."""
    k = len(text) // 3
    return text[: len(text) - k] + following[:k]


def _compare(text: str, canon: str, following: str, following_canon: str) -> tuple:
    changed = edited(text, following)
    changed_canon = canonical(changed)
    return len(text), hashlib.sha256(changed.encode()).hexdigest(), digest(canon), digest(changed_canon), float(changed_canon == canon), float(following_canon == canon)


def _walk(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    part, held = TaskContext.get().partitionId(), None
    for batch in batches:
        rows = []
        for doc_id, text in zip(batch["doc_id"].astype("Int64"), batch["text"]):
            doc_id, canon = None if doc_id is pd.NA else int(doc_id), canonical(text)
            if held is None:
                rows.append(("head", part, doc_id, text, *[None] * 6))
            else:
                rows.append(("row", part, held[0], None, *_compare(held[1], held[2], text, canon)))
            held = (doc_id, text, canon)
        yield _frame(rows)
    if held is not None:
        yield _frame([("tail", part, held[0], held[1], *[None] * 6)])


def _frame(rows: list[tuple]) -> pd.DataFrame:
    kinds = {"part": "int32", "doc_id": "Int64", "n_chars": "Int64", "near_edited": "float64", "near_next": "float64"}
    names = ["kind", "part", "doc_id", "text", *FIELDS]
    return pd.DataFrame({n: pd.Series([r[i] for r in rows], dtype=kinds.get(n, "object")) for i, n in enumerate(names)})


def _finish(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        yield _frame([("row", part, doc_id, None, *_compare(text, canonical(text), nxt, canonical(nxt))) for part, doc_id, text, nxt in zip(batch["part"], batch["doc_id"].astype("Int64"), batch["text"], batch["next_text"])])


def neighbour_digests(docs: DataFrame) -> DataFrame:
    """Digest of every text, of its edited text, and how both compare; doc_id descending, after the last the first."""
    spark = docs.sparkSession
    ship(spark)
    order = F.col("doc_id").desc_nulls_last()
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    with small_batches(spark):
        walked = materialise(rows.repartitionByRange(order).sortWithinPartitions(order, "text").mapInPandas(_walk, WALKED), "digest-walk")
    parts = sorted(r.part for r in walked.filter("kind = 'head'").select("part").collect())  # one number a partition
    ring = spark.createDataFrame(list(zip(parts, parts[1:] + parts[:1])), "part int, next_part int")
    heads = walked.filter("kind = 'head'").select(F.col("part").alias("next_part"), F.col("text").alias("next_text"))
    tails = walked.filter("kind = 'tail'").select("part", "doc_id", "text").join(ring, "part").join(heads, "next_part").mapInPandas(_finish, WALKED)
    return walked.filter("kind = 'row'").unionByName(tails).select("doc_id", *FIELDS)


def _canonicals(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        canon = [canonical(t) for t in batch["text"]]
        yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "digest": [digest(c) for c in canon], "canon": canon})


def split_buckets(docs: DataFrame, digests: DataFrame) -> DataFrame | None:
    """doc_id, digest and ordinal of documents whose canonical text differs from others of their bucket; None if no bucket is mixed."""
    spark = docs.sparkSession
    shared = digests.groupBy("digest").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("digest")
    members = digests.join(shared, "digest", "left_semi").select("doc_id").distinct()
    members = materialise(members, "digest-shared")
    if members.count() <= BROADCAST_IDS:
        members = F.broadcast(members)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).join(members, "doc_id", "left_semi")
    texts = rows.mapInPandas(_canonicals, "doc_id long, digest string, canon string")
    variants = texts.groupBy("digest", "canon").agg(F.min("doc_id").alias("first_id"))  # equal bytes meet here
    mixed = variants.groupBy("digest").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("digest")
    with small_batches(spark):
        mixed = materialise(mixed, "digest-mixed")
        if mixed.isEmpty():
            return None
        odd = variants.join(mixed, "digest", "left_semi").withColumn("ordinal", F.row_number().over(Window.partitionBy("digest").orderBy("first_id")) - 1)
        return materialise(texts.join(odd, ["digest", "canon"]).select("doc_id", "digest", "ordinal").distinct(), "digest-split")


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, fingerprint and edited_fingerprint, the edited text's SHA-256 and the two likenesses of every row."""
    found = materialise(neighbour_digests(docs), "digests")
    split = split_buckets(docs, found)
    if split is None:
        found = found.withColumn("fingerprint", F.col("digest"))
    else:
        found = found.join(split, ["doc_id", "digest"], "left").withColumn("fingerprint", F.when(F.col("ordinal") > 0, F.concat_ws("-", "digest", F.col("ordinal").cast("string"))).otherwise(F.col("digest")))
    same = F.when(F.col("near_edited") == 1, F.col("fingerprint"))
    apart = F.when(F.col("edited_digest") == F.col("digest"), F.concat("edited_digest", F.lit("-edited"))).otherwise(F.col("edited_digest"))
    return found.withColumn("edited_fingerprint", F.coalesce(same, apart))


def exact_classes(docs: DataFrame) -> DataFrame:
    """doc_id and class_id, the smallest doc_id with an equal canonical text."""
    found = fingerprints(docs).select("doc_id", "fingerprint")
    return found.join(found.groupBy("fingerprint").agg(F.min("doc_id").alias("class_id")), "fingerprint").select("doc_id", "class_id", "fingerprint")


def op3_exact_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of all documents and of their edited texts."""
    return fingerprints(table(spark, sf_dir, "documents")).select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next")
