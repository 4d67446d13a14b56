"""The relational surface around the operator: one registered query for each operation, with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from .functions import udfs
from .sources.shared import new_folder, ship
from .workloads import rounded, table

ORDER_COLUMNS = ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderpriority"]
ORDER_SQL = f"SELECT {', '.join(ORDER_COLUMNS)} FROM orders"


def t(name: str, *columns: str):
    """The table as a function of session and folder, with some of its columns."""
    return lambda s, d: table(s, d, name).select(*columns) if columns else table(s, d, name)


orders, customer, nation, region, events, part, lineitem = (t(n) for n in ("orders", "customer", "nation", "region", "events", "part", "lineitem"))


def _round_trip(fmt: str, partition: str | None = None):
    def run(s: SparkSession, d: str) -> DataFrame:
        rows = orders(s, d).select(*ORDER_COLUMNS)
        path = new_folder(s, f"sink-{fmt}")
        writer = rows.write.partitionBy(partition) if partition else rows.write
        writer.format(fmt).option("header", "true").save(path)
        return s.read.format(fmt).schema(rows.schema).option("header", "true").load(path).select(*ORDER_COLUMNS)

    return run


def r_join_asof(s: SparkSession, d: str) -> DataFrame:
    """For each error its user's latest earlier view: one union, one window; no range join."""
    e = events(s, d).select("event_id", "user_id", "ts", "event_type").filter("event_type in ('error', 'view')")
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(before)
    return e.withColumn("view_id", seen).filter("event_type = 'error'").select("event_id", "view_id")


def r_join_interval(s: SparkSession, d: str) -> DataFrame:
    """Pairs of a user's errors and purchases within one hour: hours as buckets, the neighbours' too, then the exact test."""
    e = events(s, d).select("event_id", "user_id", "ts", "event_type").withColumn("sec", F.unix_micros(F.col("ts").cast("timestamp")) / 1e6)
    x = e.filter("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"), F.col("sec").alias("at"), F.floor(F.col("sec") / 3600).alias("bucket"))
    y = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("sec").alias("then"), F.explode(F.sequence(F.floor(F.col("sec") / 3600) - 1, F.floor(F.col("sec") / 3600) + 1)).alias("bucket"))
    return x.join(y, ["user_id", "bucket"]).filter(F.abs(F.col("at") - F.col("then")) <= 3600).select("error_id", "purchase_id")


def r_join_range(s: SparkSession, d: str) -> DataFrame:
    bands = s.createDataFrame([("low", 0.0, 50.0), ("mid", 50.0, 150.0), ("high", 150.0, 1e9)], "band string, low double, high double")
    return events(s, d).join(F.broadcast(bands), (F.col("value") >= F.col("low")) & (F.col("value") < F.col("high"))).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


def r_pandas_udf(s: SparkSession, d: str) -> DataFrame:
    ship(s)
    return part(s, d).select("p_partkey", F.round(pandas_udf(udfs.doubled, "double")("p_retailprice"), 4).alias("twice"))


def r_grouped_agg_udf(s: SparkSession, d: str) -> DataFrame:
    ship(s)
    spread = pandas_udf(udfs.spread, "double", F.PandasUDFType.GROUPED_AGG)
    return part(s, d).groupBy("p_brand").agg(F.round(spread("p_retailprice"), 4).alias("spread"))


def r_udtf(s: SparkSession, d: str) -> DataFrame:
    ship(s)
    s.udtf.register("contrast_items", udtf(udfs.ContrastItems, returnType="item string, order_ int"))
    part(s, d).createOrReplaceTempView("udtf_part")
    return s.sql("SELECT item, order_, count(*) AS n FROM udtf_part, LATERAL contrast_items(p_brand, p_type, p_size) GROUP BY item, order_")


def r_map_in_arrow(s: SparkSession, d: str) -> DataFrame:
    ship(s)
    return part(s, d).select("p_partkey", "p_size").mapInArrow(udfs.sizes, "p_partkey long, size_band long")


def _by_user(frame_rows: bool):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return w.rowsBetween(Window.unboundedPreceding, 0) if frame_rows else w


C, P = F.col, Window.partitionBy
_cust = lambda s, d: customer(s, d).select("c_custkey", "c_nationkey", "c_mktsegment")
_ord = lambda s, d: orders(s, d).select("o_orderkey", "o_custkey", "o_orderstatus")
_on = lambda: C("o_custkey") == C("c_custkey")
#: Urgent pending orders and the customers of one segment: sides with rows that have no partner.
_few = lambda s, d: orders(s, d).filter("o_orderstatus = 'P' and o_orderpriority = '1-URGENT'").select("o_orderkey", "o_custkey", "o_orderstatus")
FEW = "(SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_orderstatus = 'P' AND o_orderpriority = '1-URGENT')"


def _count_by(df: DataFrame, *keys: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))


REGISTERED: dict[str, tuple] = {
    "r_scan_parquet": (t("orders", *ORDER_COLUMNS), ORDER_SQL),
    "r_csv_roundtrip": (_round_trip("csv"), ORDER_SQL),
    "r_json_roundtrip": (_round_trip("json"), ORDER_SQL),
    "r_orc_roundtrip": (_round_trip("orc"), ORDER_SQL),
    "r_partitioned_write": (_round_trip("parquet", "o_orderstatus"), ORDER_SQL),
    "r_project_filter": (lambda s, d: lineitem(s, d).filter("l_quantity > 45 and l_discount < 0.02").select("l_orderkey", "l_linenumber", "l_quantity"), "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_discount < 0.02"),
    "r_predicates": (lambda s, d: orders(s, d).filter(C("o_orderpriority").like("%HIGH%") & C("o_orderstatus").isin("F", "O") & C("o_totalprice").between(1000, 200000) & C("o_orderdate").isNotNull()).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderpriority LIKE '%HIGH%' AND o_orderstatus IN ('F','O') AND o_totalprice BETWEEN 1000 AND 200000 AND o_orderdate IS NOT NULL"),
    "r_case_bucket": (lambda s, d: _count_by(lineitem(s, d).select(F.when(C("l_quantity") < 10, "small").when(C("l_quantity") < 30, "medium").otherwise("large").alias("bucket")), "bucket"), "SELECT CASE WHEN l_quantity < 10 THEN 'small' WHEN l_quantity < 30 THEN 'medium' ELSE 'large' END AS bucket, count(*) AS n FROM lineitem GROUP BY 1"),
    "r_join_broadcast": (lambda s, d: _count_by(_cust(s, d).join(nation(s, d).hint("broadcast"), C("c_nationkey") == C("n_nationkey")), "n_name"), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1"),
    "r_join_sort_merge": (lambda s, d: _count_by(_ord(s, d).hint("merge").join(_cust(s, d), _on()), "c_mktsegment"), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "r_join_shuffle_hash": (lambda s, d: _count_by(_ord(s, d).join(_cust(s, d).hint("shuffle_hash"), _on()), "c_nationkey"), "SELECT c_nationkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"),
    "r_join_theta": (lambda s, d: nation(s, d).join(region(s, d), C("n_regionkey") < C("r_regionkey")).select("n_name", "r_name"), "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey"),
    "r_join_range": (r_join_range, "SELECT CASE WHEN value < 50 THEN 'low' WHEN value < 150 THEN 'mid' ELSE 'high' END AS band, count(*) AS n FROM events WHERE value >= 0 AND value < 1e9 GROUP BY 1"),
    "r_join_asof": (r_join_asof, "WITH v AS (SELECT * FROM events WHERE event_type = 'view') SELECT e.event_id, (SELECT v.event_id FROM v WHERE v.user_id = e.user_id AND (v.ts, v.event_id) < (e.ts, e.event_id) ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS view_id FROM events e WHERE e.event_type = 'error'"),
    "r_join_interval": (r_join_interval, "SELECT x.event_id AS error_id, y.event_id AS purchase_id FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_type = 'error' AND y.event_type = 'purchase' AND abs(epoch_us(x.ts) - epoch_us(y.ts)) <= 3600000000"),
    "r_join_left": (lambda s, d: _count_by(_cust(s, d).join(_few(s, d), _on(), "left").withColumn("has", C("o_orderkey").isNotNull()), "c_mktsegment", "has"), f"SELECT c_mktsegment, o_orderkey IS NOT NULL AS has, count(*) AS n FROM customer LEFT JOIN {FEW} ON o_custkey = c_custkey GROUP BY ALL"),
    "r_join_full": (lambda s, d: _count_by(_cust(s, d).filter("c_mktsegment = 'BUILDING'").join(_few(s, d), _on(), "full_outer").select(C("c_custkey").isNull().alias("no_customer"), C("o_custkey").isNull().alias("no_order")), "no_customer", "no_order"), f"SELECT c_custkey IS NULL AS no_customer, o_custkey IS NULL AS no_order, count(*) AS n FROM (SELECT * FROM customer WHERE c_mktsegment = 'BUILDING') FULL JOIN {FEW} ON o_custkey = c_custkey GROUP BY ALL"),
    "r_join_semi": (lambda s, d: _cust(s, d).join(_few(s, d), _on(), "left_semi").select("c_custkey"), f"SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM {FEW})"),
    "r_join_anti": (lambda s, d: _cust(s, d).join(_few(s, d), _on(), "left_anti").select("c_custkey"), f"SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM {FEW})"),
    "r_join_null_safe": (lambda s, d: _count_by(_cust(s, d).select(F.nullif(C("c_nationkey"), F.lit(3)).alias("k")).join(nation(s, d).select(F.nullif(C("n_nationkey"), F.lit(3)).alias("m"), "n_name"), C("k").eqNullSafe(C("m"))), "n_name"), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON nullif(c_nationkey, 3) IS NOT DISTINCT FROM nullif(n_nationkey, 3) GROUP BY 1"),
    "r_join_natural": (lambda s, d: nation(s, d).withColumnRenamed("n_regionkey", "regionkey").join(region(s, d).withColumnRenamed("r_regionkey", "regionkey"), "regionkey").select("regionkey", "n_name", "r_name"), "SELECT regionkey, n_name, r_name FROM (SELECT n_regionkey AS regionkey, n_name FROM nation) NATURAL JOIN (SELECT r_regionkey AS regionkey, r_name FROM region)"),
    "r_join_cross": (lambda s, d: region(s, d).select("r_name").crossJoin(region(s, d).select(C("r_name").alias("other"))), "SELECT a.r_name, b.r_name AS other FROM region a CROSS JOIN region b"),
    "r_agg_group": (lambda s, d: rounded(lineitem(s, d).groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"), F.avg("l_extendedprice").alias("price")), 2), "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 2) AS price FROM lineitem GROUP BY 1, 2"),
    "r_agg_distinct": (lambda s, d: lineitem(s, d).groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1"),
    "r_agg_filtered": (lambda s, d: events(s, d).groupBy("event_type").agg(F.count_if(C("value") > 100).alias("high"), F.sum(F.when(C("user_id") % 2 == 0, 1).otherwise(0)).alias("even")), "SELECT event_type, count(*) FILTER (WHERE value > 100) AS high, CAST(sum(CASE WHEN user_id % 2 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS even FROM events GROUP BY 1"),
    "r_agg_percentile": (lambda s, d: rounded(events(s, d).groupBy("event_type").agg(F.percentile("value", F.lit(0.5)).alias("median"), F.percentile("value", F.lit(0.95)).alias("p95"))), "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.95), 6) AS p95 FROM events GROUP BY 1"),
    "r_agg_approx_distinct": (lambda s, d: events(s, d).groupBy("event_type").agg((F.abs(F.approx_count_distinct("user_id", 0.02) - F.count_distinct("user_id")) <= 0.1 * F.count_distinct("user_id")).alias("near")), "SELECT event_type, TRUE AS near FROM events GROUP BY 1"),
    "r_grouping_sets": (lambda s, d: orders(s, d).groupingSets([[C("o_orderstatus")], [C("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"),
    "r_cube": (lambda s, d: orders(s, d).cube("o_orderstatus", "o_orderpriority").agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n")), "SELECT o_orderstatus, o_orderpriority, grouping_id(o_orderstatus, o_orderpriority) AS gid, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
    "r_rollup": (lambda s, d: orders(s, d).rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)"),
    "r_win_rank": (lambda s, d: orders(s, d).select("o_orderkey", F.rank().over(P("o_custkey").orderBy("o_totalprice")).cast("long").alias("rk"), F.dense_rank().over(P("o_custkey").orderBy("o_orderstatus")).cast("long").alias("dr"), F.row_number().over(P("o_custkey").orderBy("o_orderkey")).cast("long").alias("rn")), "SELECT o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS dr, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS rn FROM orders"),
    "r_win_lag": (lambda s, d: events(s, d).select("event_id", F.lag("event_type").over(_by_user(False)).alias("before"), F.lead("event_type").over(_by_user(False)).alias("after")), "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"),
    "r_win_running": (lambda s, d: events(s, d).select("event_id", F.count(F.lit(1)).over(_by_user(True)).alias("so_far"), F.max("value").over(_by_user(True)).alias("top")), "SELECT event_id, count(*) OVER w AS so_far, max(value) OVER w AS top FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"),
    "r_win_range": (lambda s, d: orders(s, d).select("o_orderkey", F.count(F.lit(1)).over(P("o_orderstatus").orderBy("o_custkey").rangeBetween(-5, 5)).alias("near")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderstatus ORDER BY o_custkey RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS near FROM orders"),
    "r_win_ntile": (lambda s, d: orders(s, d).select("o_orderkey", F.ntile(4).over(P("o_orderstatus").orderBy("o_totalprice", "o_orderkey")).cast("long").alias("quarter")), "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey) AS quarter FROM orders"),
    "r_sort_limit": (lambda s, d: orders(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10"),
    "r_topk_per_group": (lambda s, d: orders(s, d).withColumn("rn", F.row_number().over(P("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")).cast("long")).filter("rn <= 3").select("o_orderpriority", "o_orderkey", "rn"), "SELECT o_orderpriority, o_orderkey, rn FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3"),
    "r_union": (lambda s, d: customer(s, d).select(C("c_nationkey").alias("k")).union(t("supplier")(s, d).select("s_nationkey")).distinct(), "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier"),
    "r_union_all": (lambda s, d: customer(s, d).select(C("c_nationkey").alias("k")).unionAll(t("supplier")(s, d).select("s_nationkey")), "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier"),
    "r_intersect": (lambda s, d: customer(s, d).select(C("c_nationkey").alias("k")).intersect(t("supplier")(s, d).select("s_nationkey")), "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier"),
    "r_except": (lambda s, d: customer(s, d).select(C("c_custkey").alias("k")).subtract(_few(s, d).select("o_custkey")), f"SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM {FEW}"),
    "r_except_all": (lambda s, d: customer(s, d).select(C("c_nationkey").alias("k")).exceptAll(t("supplier")(s, d).select("s_nationkey")), "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier"),
    "r_str": (lambda s, d: t("documents")(s, d).select("doc_id", F.concat(F.substring("text", 1, 12), F.lit("..")).alias("head"), F.length("text").cast("long").alias("size"), F.size(F.split("text", " ")).cast("long").alias("pieces")), "SELECT doc_id, substr(text, 1, 12) || '..' AS head, length(text) AS size, CAST(len(string_split(text, ' ')) AS BIGINT) AS pieces FROM documents"),
    "r_date": (lambda s, d: orders(s, d).select("o_orderkey", F.year("o_orderdate").cast("long").alias("yr"), F.month("o_orderdate").cast("long").alias("mon"), F.date_format("o_orderdate", "yyyy-MM-dd").alias("day")), "SELECT o_orderkey, year(o_orderdate) AS yr, month(o_orderdate) AS mon, strftime(o_orderdate, '%Y-%m-%d') AS day FROM orders"),
    "r_math": (lambda s, d: rounded(orders(s, d).select("o_orderkey", F.ln("o_totalprice").alias("l"), F.sqrt("o_totalprice").alias("r"), F.floor(C("o_totalprice") / 1000).alias("k"))), "SELECT o_orderkey, round(ln(o_totalprice), 6) AS l, round(sqrt(o_totalprice), 6) AS r, CAST(floor(o_totalprice / 1000) AS BIGINT) AS k FROM orders"),
    "r_array": (lambda s, d: t("embeddings")(s, d).select("vec_id", F.size("embedding").cast("long").alias("dims"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive")), "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS dims, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive FROM embeddings"),
    "r_map": (lambda s, d: nation(s, d).select("n_nationkey", F.map_from_entries(F.array(F.struct(F.lit("name").alias("k"), C("n_name").alias("v")), F.struct(F.lit("region").alias("k"), C("n_regionkey").cast("string").alias("v")))).alias("m")).select("n_nationkey", C("m")["name"].alias("name"), F.size("m").cast("long").alias("size")), "SELECT n_nationkey, n_name AS name, CAST(2 AS BIGINT) AS size FROM nation"),
    "r_json": (lambda s, d: _count_by(events(s, d).select(F.from_json("props", "k bigint")["k"].alias("k")), "k"), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1"),
    "r_url": (lambda s, d: t("pages")(s, d).select("page_id", F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host")), "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host FROM pages"),
    "r_unpivot": (lambda s, d: orders(s, d).select("o_orderkey", "o_orderstatus", "o_orderpriority").unpivot("o_orderkey", ["o_orderstatus", "o_orderpriority"], "col", "value"), "SELECT o_orderkey, 'o_orderstatus' AS col, o_orderstatus AS value FROM orders UNION ALL SELECT o_orderkey, 'o_orderpriority', o_orderpriority FROM orders"),
    "r_pivot": (lambda s, d: orders(s, d).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))), "SELECT o_orderpriority, nullif(count(*) FILTER (WHERE o_orderstatus = 'F'), 0) AS F, nullif(count(*) FILTER (WHERE o_orderstatus = 'O'), 0) AS O, nullif(count(*) FILTER (WHERE o_orderstatus = 'P'), 0) AS P FROM orders GROUP BY 1"),
    "r_pandas_udf": (r_pandas_udf, "SELECT p_partkey, round(p_retailprice * 2, 4) AS twice FROM part"),
    "r_grouped_agg_udf": (r_grouped_agg_udf, "SELECT p_brand, round(max(p_retailprice) - min(p_retailprice), 4) AS spread FROM part GROUP BY 1"),
    "r_udtf": (r_udtf, "WITH p AS (SELECT 'brand=' || p_brand AS a, 'type=' || p_type AS b, 'band=' || CAST(p_size // 10 AS VARCHAR) AS c FROM part) SELECT item, order_, count(*) AS n FROM (SELECT a AS item, 1 AS order_ FROM p UNION ALL SELECT b, 1 FROM p UNION ALL SELECT c, 1 FROM p UNION ALL SELECT a || '|' || b, 2 FROM p UNION ALL SELECT a || '|' || c, 2 FROM p UNION ALL SELECT b || '|' || c, 2 FROM p) GROUP BY 1, 2"),
    "r_map_in_arrow": (r_map_in_arrow, "SELECT p_partkey, CAST(p_size // 10 AS BIGINT) AS size_band FROM part"),
}

QUERIES = {k: v[0] for k, v in REGISTERED.items()}
ORACLE_SQL = {k: v[1] for k, v in REGISTERED.items()}
