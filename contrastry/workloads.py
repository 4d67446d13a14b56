"""Experiment workloads on the given tables: a relation with a Boolean side in Spark, the same in SQL, and what is asked of it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.metrics import diagnosis_cost, influence, intervention, mean_shift, odds_ratio, risk_ratio, support, background_lift
from .operators.contrast import contrast_by
from .plans.plainsql import to_plain_sql
from .spec import FD, Clause, ContrastSpec

SIDE = "is_test"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    """Doubles rounded, so that sums in another order compare equal."""
    return df.select(*[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


@dataclass(frozen=True)
class Workload:
    """frame: the relation with is_test; sql: the same in DuckDB."""

    frame: Callable[[SparkSession, str], DataFrame]
    sql: str
    on: tuple[str, ...]
    compare_by: tuple[Clause, ...]
    max_order: int = 3
    minimal: bool = True
    fds: tuple[FD, ...] = ()
    null_policy: str = "skip"

    def query(self, **options) -> Callable[[SparkSession, str], DataFrame]:
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            return rounded(contrast_by(self.frame(spark, sf_dir), F.col(SIDE), self.on, self.compare_by, self.max_order, self.minimal, fds=self.fds, null_policy=self.null_policy, **options))

        return run

    @property
    def spec(self) -> ContrastSpec:
        return ContrastSpec(self.on, self.compare_by, self.max_order, self.minimal, self.fds, self.null_policy)

    def oracle(self) -> str:
        return to_plain_sql(self.spec, self.sql, SIDE, digits=6)


def big(c: str) -> str:
    return f"cast({c} as bigint)"


EVENT_DIMS = ("hr", "dow", "user_mod", "k_band")
EVENT_SQL = "CAST(hour(ts) AS BIGINT) AS hr, CAST(isodow(ts) AS BIGINT) AS dow, user_id % 10 AS user_mod, CAST(floor(CAST(json_extract_string(props, '$.k') AS BIGINT) / 10.0) AS BIGINT) AS k_band, CAST(least(floor(value / 50), 5) AS BIGINT) AS value_band"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(
        "ts", "event_type", "value", F.hour("ts").cast("long").alias("hr"), F.expr("cast(extract(dayofweek_iso from ts) as bigint)").alias("dow"), (F.col("user_id") % 10).alias("user_mod"),
        F.floor(F.get_json_object("props", "$.k").cast("long") / 10).alias("k_band"), F.least(F.floor(F.col("value") / 50), F.lit(5)).cast("long").alias("value_band"),
    )


def _error_events(spark, sf_dir):
    return events(spark, sf_dir).withColumn(SIDE, F.col("event_type") == "error")


def _error_weeks(spark, sf_dir):
    e, ts = events(spark, sf_dir).filter("event_type = 'error'"), F.col("ts")
    day = lambda d: F.lit(f"2024-01-{d}").cast("timestamp_ntz")
    return e.withColumn(SIDE, F.when((ts >= day("15")) & (ts < day("22")), F.lit(True)).when((ts >= day("08")) & (ts < day("15")), F.lit(False)))


def _event_periods(spark, sf_dir):
    return events(spark, sf_dir).withColumn(SIDE, F.col("ts") >= F.lit("2024-01-16").cast("timestamp_ntz"))


def _high_events(spark, sf_dir):
    e = events(spark, sf_dir)
    cut = e.agg(F.percentile("value", F.lit(0.9))).first()[0]
    return e.withColumn(SIDE, F.col("value") >= cut)


ORDER_DIMS = ("o_orderstatus", "o_orderpriority", "c_mktsegment", "n_name", "r_name")
ORDER_SQL = """SELECT o_orderstatus, o_orderpriority, c_mktsegment, n_name, r_name, n_nationkey, n_regionkey, o_totalprice,
CASE WHEN year(o_orderdate) = 1998 THEN TRUE WHEN year(o_orderdate) = 1996 THEN FALSE END AS is_test
FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    year = F.year("o_orderdate")
    places = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(places, F.col("c_nationkey") == F.col("n_nationkey"))
    side = F.when(year == 1998, F.lit(True)).when(year == 1996, F.lit(False))
    return rows.select(*ORDER_DIMS, "n_nationkey", "n_regionkey", "o_totalprice", side.alias(SIDE)).filter(F.col(SIDE).isNotNull())


DOC_SQL = "SELECT lang, source, CAST(least(floor(n_chars / 1000.0), 10) AS BIGINT) AS size_band, quality, toxic, n_chars"


def labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(table(spark, sf_dir, "labels"), "doc_id")
    return docs.select("lang", "source", F.least(F.floor(F.col("n_chars") / 1000), F.lit(10)).alias("size_band"), "quality", "toxic", "n_chars")


LINE_DIMS = ("qty_band", "l_returnflag", "p_type", "p_brand", "p_size")
LINE_SQL = "SELECT CAST(floor(l_quantity / 10) AS BIGINT) AS qty_band, l_returnflag, l_linestatus, l_linenumber, p_type, p_brand, p_size, {side} AS is_test FROM lineitem JOIN part ON l_partkey = p_partkey"


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = table(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand", "p_size")
    return table(spark, sf_dir, "lineitem").join(part, F.col("l_partkey") == F.col("p_partkey")).select(F.floor(F.col("l_quantity") / 10).alias("qty_band"), "l_returnflag", "l_linestatus", "l_linenumber", "p_type", "p_brand", "p_size", "l_extendedprice")


def _top_lines(spark, sf_dir):
    rows = lines(spark, sf_dir)
    cut = table(spark, sf_dir, "lineitem").agg(F.percentile("l_extendedprice", F.lit(0.999))).first()[0]
    return rows.withColumn(SIDE, F.col("l_extendedprice") >= cut)


#: A passage that counts as leaked: so many words in a row, or a whole item that is shorter.
LEAK_WORDS = 8


def _shingles(words: str, width) -> Column:
    """Distinct runs of width words of an array column."""
    starts = F.when(F.size(words) >= width, F.sequence(F.lit(1), F.size(words) - width + 1)).otherwise(F.array().cast("array<int>"))
    return F.array_distinct(F.transform(starts, lambda i: F.array_join(F.slice(words, i, width), " ")))


def leaked(docs: DataFrame, items: DataFrame) -> DataFrame:
    """doc_id of the documents that hold a passage of any item, wherever it stands in either; case and spacing do not count."""
    words = lambda df, *keep: df.select(*keep, F.filter(F.split(F.lower("text"), r"\s+"), lambda w: w != "").alias("words"))
    wanted = words(items).filter(F.size("words") > 0).withColumn("width", F.least(F.size("words"), F.lit(LEAK_WORDS)))
    wanted = wanted.select("width", F.explode(_shingles("words", F.col("width"))).alias("passage")).distinct()
    widths = wanted.select("width").distinct()  # LEAK_WORDS rows at most
    held = words(docs, "doc_id").join(F.broadcast(widths)).select("doc_id", "width", F.explode(_shingles("words", F.col("width"))).alias("passage"))
    return held.join(wanted, ["width", "passage"], "left_semi").select("doc_id").distinct()


def _bench_leak(spark, sf_dir):
    """Documents that hold a passage of a benchmark item; all passages of all items are joined with those of whole documents."""
    docs = table(spark, sf_dir, "documents")
    found = leaked(docs, table(spark, sf_dir, "benchmark")).withColumn("found", F.lit(True))
    return docs.join(found, "doc_id", "left").select("lang", "source", F.least(F.floor(F.col("n_chars") / 1000), F.lit(10)).alias("size_band"), F.coalesce("found", F.lit(False)).alias(SIDE))


RR = lambda x, s=0.01: (risk_ratio() >= x, support() >= s)
HOST_SQL = "coalesce(regexp_extract(url, '^https?://([^/?#]+)', 1), '')"

_WORDS = "list_filter(string_split_regex(lower(text), '\\s+'), lambda w: w <> '')"
_RUNS = "unnest(CASE WHEN len(words) >= width THEN list_transform(generate_series(1, len(words) - width + 1), lambda i: array_to_string(list_slice(words, i, i + width - 1), ' ')) END)"
LEAK_SQL = f"""SELECT lang, source, CAST(least(floor(n_chars / 1000.0), 10) AS BIGINT) AS size_band, doc_id IN (
  WITH items AS (SELECT {_WORDS} AS words FROM benchmark WHERE text IS NOT NULL),
  sized AS (SELECT words, CAST(least(len(words), {LEAK_WORDS}) AS BIGINT) AS width FROM items WHERE len(words) > 0),
  passages AS (SELECT DISTINCT width, {_RUNS} AS passage FROM sized),
  held AS (SELECT doc_id, width, {_RUNS} AS passage FROM (SELECT doc_id, {_WORDS} AS words FROM documents WHERE text IS NOT NULL) CROSS JOIN (SELECT DISTINCT width FROM passages))
  SELECT doc_id FROM held JOIN passages USING (width, passage)) AS is_test FROM documents"""

WORKLOADS: dict[str, Workload] = {
    "w_error_events": Workload(_error_events, f"SELECT {EVENT_SQL}, event_type = 'error' AS is_test FROM events", (*EVENT_DIMS, "value_band"), RR(1.2)),
    "w_error_weeks": Workload(_error_weeks, f"SELECT {EVENT_SQL}, CASE WHEN ts >= TIMESTAMP '2024-01-15' AND ts < TIMESTAMP '2024-01-22' THEN TRUE WHEN ts >= TIMESTAMP '2024-01-08' AND ts < TIMESTAMP '2024-01-15' THEN FALSE END AS is_test FROM events WHERE event_type = 'error'", (*EVENT_DIMS, "value_band"), RR(1.2)),
    "w_period_events": Workload(_event_periods, f"SELECT event_type, {EVENT_SQL}, ts >= TIMESTAMP '2024-01-16' AS is_test FROM events", ("event_type", *EVENT_DIMS), RR(1.2)),
    "w_high_value_events": Workload(_high_events, f"SELECT event_type, {EVENT_SQL}, value >= (SELECT quantile_cont(value, 0.9) FROM events) AS is_test FROM events", ("event_type", *EVENT_DIMS), RR(1.5)),
    "w_period_orders": Workload(orders, ORDER_SQL, ORDER_DIMS, RR(1.3)),
    "w_year_orders": Workload(orders, ORDER_SQL, ORDER_DIMS, RR(1.3), minimal=False),
    "w_metric_support": Workload(orders, ORDER_SQL, ORDER_DIMS, (support() >= 0.05,), minimal=False),
    "w_metric_risk": Workload(orders, ORDER_SQL, ORDER_DIMS, RR(1.2), minimal=False),
    "w_metric_odds": Workload(orders, ORDER_SQL, ORDER_DIMS, (odds_ratio() >= 1.5, support() >= 0.01), minimal=False),
    "w_metric_mean": Workload(orders, ORDER_SQL, ORDER_DIMS, (mean_shift("o_totalprice") >= 1.2, support() >= 0.01), minimal=False),
    "w_quality_docs": Workload(lambda s, d: labelled(s, d).withColumn(SIDE, F.col("quality") == 0), f"{DOC_SQL}, quality = 0 AS is_test FROM documents JOIN labels USING (doc_id)", ("lang", "source", "size_band", "toxic"), RR(2.0)),
    "w_toxic_docs": Workload(lambda s, d: labelled(s, d).withColumn(SIDE, F.col("toxic") == 1), f"{DOC_SQL}, toxic = 1 AS is_test FROM documents JOIN labels USING (doc_id)", ("lang", "source", "size_band", "quality"), RR(2.0, 0.05)),
    "w_p999_lineitem": Workload(_top_lines, LINE_SQL.format(side="l_extendedprice >= (SELECT quantile_cont(l_extendedprice, 0.999) FROM lineitem)"), LINE_DIMS, RR(2.0)),
    "w_line_price": Workload(lambda s, d: lines(s, d).withColumn(SIDE, F.col("l_extendedprice") >= 90000), LINE_SQL.format(side="l_extendedprice >= 90000"), ("qty_band", "l_returnflag", "l_linestatus", "p_type", "p_brand", "l_linenumber"), RR(2.0)),
    "w_fd_orders": Workload(orders, ORDER_SQL, ("o_orderstatus", "o_orderpriority", "n_nationkey", "n_name", "n_regionkey", "r_name"), RR(1.3), fds=(FD("n_nationkey", "n_name"), FD("n_name", "n_nationkey"), FD("n_regionkey", "r_name"), FD("r_name", "n_regionkey"), FD("n_name", "n_regionkey"))),
    "w_fd_orders_off": Workload(orders, ORDER_SQL, ("o_orderstatus", "o_orderpriority", "n_nationkey", "n_name", "n_regionkey", "r_name"), RR(1.3)),
    "w_fim_lineitem": Workload(lambda s, d: lines(s, d).withColumn(SIDE, F.lit(True)), LINE_SQL.format(side="TRUE"), ("l_returnflag", "l_linestatus", "l_linenumber", "p_type", "p_brand"), (support() >= 0.01,), minimal=False),
    "w_fim_documents": Workload(lambda s, d: labelled(s, d).withColumn(SIDE, F.lit(True)), f"{DOC_SQL}, TRUE AS is_test FROM documents JOIN labels USING (doc_id)", ("lang", "source", "size_band", "quality", "toxic"), (support() >= 0.02,), minimal=False),
    "w_intervention_events": Workload(_event_periods, f"SELECT event_type, {EVENT_SQL}, ts >= TIMESTAMP '2024-01-16' AS is_test FROM events", ("event_type", "dow", "user_mod"), (intervention() >= 1.01, support() >= 0.02), minimal=False),
    "w_intervention_high": Workload(_high_events, f"SELECT event_type, {EVENT_SQL}, value >= (SELECT quantile_cont(value, 0.9) FROM events) AS is_test FROM events", ("event_type", "dow", "k_band"), (intervention() >= 0.1, support() >= 0.02), minimal=False),
    "w_intervention_docs": Workload(lambda s, d: labelled(s, d).withColumn(SIDE, F.col("quality") == 1), f"{DOC_SQL}, quality = 1 AS is_test FROM documents JOIN labels USING (doc_id)", ("lang", "size_band", "toxic"), (intervention("n_chars") >= 1.0, support() >= 0.02), minimal=False),
    "w_roles": Workload(
        lambda s, d: table(s, d, "conversations").select("role", F.least(F.col("turn"), F.lit(6)).alias("turn_band"), F.least(F.floor(F.length("text") / 100), F.lit(8)).alias("size_band"), (F.col("conv_id") % 2 == 0).alias(SIDE)),
        "SELECT role, least(turn, 6) AS turn_band, CAST(least(floor(length(text) / 100.0), 8) AS BIGINT) AS size_band, conv_id % 2 = 0 AS is_test FROM conversations", ("role", "turn_band", "size_band"), RR(1.1)),
    "w_pages": Workload(
        lambda s, d: table(s, d, "pages").select(F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host"), F.substring("url", 1, 5).alias("scheme"), F.least(F.floor(F.length("html") / 1000), F.lit(10)).alias("size_band"), (F.col("page_id") % 3 == 0).alias(SIDE)),
        f"SELECT {HOST_SQL} AS host, substr(url, 1, 5) AS scheme, CAST(least(floor(length(html) / 1000.0), 10) AS BIGINT) AS size_band, page_id % 3 = 0 AS is_test FROM pages", ("host", "scheme", "size_band"), RR(1.2, 0.02)),
    "w_vec_labels": Workload(
        lambda s, d: table(s, d, "embeddings").select("label", (F.element_at("embedding", 1) > 0).alias("first_up"), (F.element_at("embedding", 2) > 0).alias("second_up"), (F.element_at("embedding", 3) > 0).alias(SIDE)),
        "SELECT label, embedding[1] > 0 AS first_up, embedding[2] > 0 AS second_up, embedding[3] > 0 AS is_test FROM embeddings", ("label", "first_up", "second_up"), RR(1.2, 0.02)),
    "w_bench_leak": Workload(
        _bench_leak,
        LEAK_SQL,
        ("lang", "source", "size_band"), RR(1.5, 0.05)),
    # Metrics and variants of the operator on one relation each.
    "m_contrast_cost": Workload(lambda s, d: labelled(s, d).withColumn(SIDE, F.col("quality") == 0), f"{DOC_SQL}, quality = 0 AS is_test FROM documents JOIN labels USING (doc_id)", ("lang", "source", "size_band", "toxic"), (diagnosis_cost(0.01) <= 30.0, support() >= 0.02), minimal=False),
    "m_contrast_influence": Workload(lambda s, d: labelled(s, d).withColumn(SIDE, F.col("quality") == 0), f"{DOC_SQL}, quality = 0 AS is_test FROM documents JOIN labels USING (doc_id)", ("lang", "source", "toxic"), (influence("n_chars", 0.5, "delta") >= 100.0, support() >= 0.02), minimal=False),
    "m_contrast_influence_left": Workload(lambda s, d: labelled(s, d).withColumn(SIDE, F.col("quality") == 0), f"{DOC_SQL}, quality = 0 AS is_test FROM documents JOIN labels USING (doc_id)", ("lang", "source", "toxic"), (influence("n_chars", 0.9) >= 100.0, support() >= 0.02), minimal=False),
    "m_contrast_lift": Workload(orders, ORDER_SQL, ORDER_DIMS, (background_lift() >= 1.1, support() >= 0.02)),
    "m_contrast_mean_percent": Workload(orders, ORDER_SQL, ORDER_DIMS, (mean_shift("o_totalprice", "percent") >= 15.0, support() >= 0.01)),
}
_docs = WORKLOADS["w_quality_docs"]
_nulls_sql = f"SELECT CASE WHEN source < 'src15' THEN lang END AS lang, source, size_band, toxic, is_test FROM ({_docs.sql})"


def _with_nulls(spark, sf_dir):
    return _docs.frame(spark, sf_dir).withColumn("lang", F.when(F.col("source") < "src15", F.col("lang")))


WORKLOADS |= {
    "m_contrast_support": replace(_docs, compare_by=(support() >= 0.05,), minimal=False),
    "m_contrast_risk": _docs,
    "m_contrast_odds": replace(_docs, compare_by=(odds_ratio() >= 2.0, support() >= 0.02)),
    "m_contrast_mean": replace(_docs, compare_by=(mean_shift("n_chars") >= 1.1, support() >= 0.02)),
    "m_contrast_intervention": replace(_docs, compare_by=(intervention() >= 0.17, support() >= 0.02), minimal=False),
    "m_minimal_on": _docs,
    "m_minimal_off": replace(_docs, minimal=False),
    **{f"m_order_{k}": replace(_docs, max_order=k, minimal=False) for k in (1, 2, 3, 4)},
    "m_null_skip": replace(_docs, frame=_with_nulls, sql=_nulls_sql),
    "m_null_value": replace(_docs, frame=_with_nulls, sql=_nulls_sql, null_policy="value", minimal=False),
}
