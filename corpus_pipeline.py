"""A corpus pipeline of five operators, each stage over all that the one before it kept.

Language identification removes documents without a recognisable language, the n-gram Jaccard join
keeps one document of each group of near copies, personal data is masked, sources are mixed to their
target weights (a document taken twice stays twice, one taken no time goes), and texts are encoded to
byte-level BPE. Stages but the last return the columns of documents; labels are not used.

Defined results: a document is its doc_id (null is an id like others) with its text. Null and empty texts and
texts without a letter go in the first stage; when no language can be learnt all others stay. Repeated
rows are one document from the second stage on; of one doc_id with different texts each text is a
document. Very long texts are whole. A null source is a source of its own. An empty table gives no
rows from each stage; columns other than those of documents are not read, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contrastry.llm import bpe, language, mixing, ngram_join, pii
from contrastry.llm.common import materialise, table, text_mark

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a recognised language, which replaces the given one."""
    profiles = language.learn(docs)
    if not profiles.langs:  # nothing to compare with: only texts without a letter go
        return docs.filter(F.col("text").rlike(r"\p{L}")).select(*COLUMNS)
    found = language.predict(docs, profiles, keep=COLUMNS)
    return found.filter(F.col("lang_pred") != language.UNKNOWN).withColumn("lang", F.col("lang_pred")).select(*COLUMNS)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component: the smallest doc_id (null last), of its texts the one with the smallest mark; of repeated rows one."""
    marked = docs.select(*COLUMNS, F.col("doc_id").cast("long").alias("key_id"), text_mark().alias("key_mark"))
    chosen = ngram_join.NgramJoin(docs, width=5, percent=80).representatives()
    same = F.col("key_id").eqNullSafe(chosen.doc_id) & (F.col("key_mark") == chosen.mark)
    return marked.join(chosen, same, "left_semi").dropDuplicates(["key_id", "key_mark"]).select(*COLUMNS)


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with personal data replaced by its kind; n_chars follows."""
    return pii.mask(docs.select(*COLUMNS)).withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mix takes it, rows without doc_id and repeated rows too."""
    return mixing.mixed(docs.select(*COLUMNS))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens and digests of ids and of decoded bytes."""
    return bpe.digest_documents(docs)


STAGES = [
    ("language identification", identify_language),
    ("n-gram Jaccard join", drop_near_copies),
    ("personal data", mask_personal_data),
    ("source mixing", mix_sources),
    ("byte-level BPE", encode),
]
#: Hyperdimensional profiles, components and the cube method are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each but the last written and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
