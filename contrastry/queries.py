"""Registered queries of the contrast methods, and their SQL."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines import engines, relational
from .functions.metrics import background_z, define_metric, diagnosis_cost, divided, divided_sql, influence, intervention, mean_shift, risk_ratio, support
from .operators import anti, cover, explain, fd, itemsets
from .operators.contrast import contrast, contrast_by, contrast_filters, contrast_periods
from .operators.join import JoinDim, agreement, contrast_join
from .plans.costmodel import combo_count
from .plans.plainsql import to_plain_sql, to_spark_sql
from .plans.sqlfront import contrast_sql
from .spec import FD, Agg, ContrastSpec, PhysicalOptions
from .workloads import DOC_SQL, ORDER_SQL, SIDE, WORKLOADS, Workload, events, labelled, lines, rounded, table

DOCS = WORKLOADS["w_quality_docs"]
JOIN_ON = ("s_nationkey", "qty_band")
JOIN_CLAUSES = (risk_ratio() >= 1.1, support() >= 0.001)


def _two(w: Workload, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    rows = w.frame(spark, sf_dir)
    return rows.filter(SIDE).drop(SIDE), rows.filter(~F.col(SIDE)).drop(SIDE)


def _custom() -> tuple:
    """Difference of the matching shares, weighted by document length: a metric of the user's own."""
    chars = Agg("chars", "cast(n_chars as double)")
    h = lambda v: divided(v["chars"].a, v["chars"].gt) - divided(v["chars"].b, v["chars"].gc)
    sql = lambda c: f"{divided_sql(c('chars', 'a'), c('chars', 'gt'))} - {divided_sql(c('chars', 'b'), c('chars', 'gc'))}"
    return (define_metric("share_gap", (chars,), h, sql=sql) >= 0.02, support() >= 0.02)


def m_contrast_custom(spark, sf_dir):
    return rounded(contrast_by(DOCS.frame(spark, sf_dir), F.col(SIDE), DOCS.on, _custom()))


def m_contrast_z(spark, sf_dir):
    return rounded(contrast_by(DOCS.frame(spark, sf_dir), F.col(SIDE), DOCS.on, Z_CLAUSES))


Z_CLAUSES = (background_z() >= 2.0, support() >= 0.02)


def _metric(*clauses, on=("lang", "source", "toxic")):
    """A contrast of labelled documents by the given clauses, all explanations, with its SQL."""
    run = lambda spark, sf_dir: rounded(contrast_by(DOCS.frame(spark, sf_dir), F.col(SIDE), on, clauses, minimal=False))
    return run, to_plain_sql(ContrastSpec(on, clauses, 3, False), DOCS.sql, SIDE, 6)


REMOVABLE = {
    "m_influence_avg": _metric(influence("n_chars", 0.5, "delta", "avg") >= 0.05, support() >= 0.02),
    "m_influence_var": _metric(influence("n_chars", 0.5, "delta", "var") >= 1.0, support() >= 0.02),
    "m_intervention_avg": _metric(intervention("n_chars", "avg") >= 1.0, support() >= 0.02),
    "m_intervention_var": _metric(intervention("n_chars", "var") >= 1.0, support() >= 0.02),
    "m_intervention_mixed": _metric(intervention("n_chars", "sum", "count") >= 300.0, support() >= 0.02),
}
EXPLAIN_ON = ("lang", "source", "toxic")


def m_explain_influence(spark, sf_dir):
    """The most influential explanations of bad documents, by the mean length that goes with them."""
    return rounded(explain.explain_influence(DOCS.frame(spark, sf_dir), F.col(SIDE), EXPLAIN_ON, "n_chars", "avg", 0.5, "delta", 0.02))


def m_explain_intervention(spark, sf_dir):
    """Two queries of their own: characters of bad documents against the number of good ones."""
    test, control = _two(DOCS, spark, sf_dir)
    return rounded(explain.explain_intervention(test, control, EXPLAIN_ON, "n_chars", "sum", "n_chars", "count", 0.02))


EXPLAIN_INFLUENCE = ContrastSpec(EXPLAIN_ON, (influence("n_chars", 0.5, "delta", "avg") >= float("-inf"), support() >= 0.02), 3, False)
EXPLAIN_INTERVENTION = ContrastSpec(EXPLAIN_ON, (intervention("n_chars", "sum", "count") >= float("-inf"), support() >= 0.02), 3, False)


def m_anti(spark, sf_dir):
    test, control = _two(DOCS, spark, sf_dir)
    return anti.anti_contrast(test, control, DOCS.on, DOCS.compare_by).groupBy(*DOCS.on).agg(F.count(F.lit(1)).alias("n"))


def m_covered(spark, sf_dir):
    test, control = _two(DOCS, spark, sf_dir)
    return anti.covered(test, contrast(test, control, DOCS.on, DOCS.compare_by), DOCS.on).groupBy(*DOCS.on).agg(F.count(F.lit(1)).alias("n"))


def _cover_sql(want: str) -> str:
    inside = " AND ".join(f"(p.{c} IS NULL OR p.{c} = t.{c})" for c in DOCS.on)
    return f"SELECT {', '.join(DOCS.on)}, count(*) AS n FROM ({DOCS.sql}) t WHERE is_test AND {want} (SELECT 1 FROM ({DOCS.oracle()}) p WHERE {inside}) GROUP BY ALL"


def m_plain_sql(spark, sf_dir):
    """The rewriting as one statement, run by Spark."""
    DOCS.frame(spark, sf_dir).createOrReplaceTempView("plain_sql_base")
    return rounded(spark.sql(to_spark_sql(DOCS.spec, "SELECT * FROM plain_sql_base")))


def m_sql_surface(spark, sf_dir):
    """The infix statement over two sub-selects."""
    DOCS.frame(spark, sf_dir).createOrReplaceTempView("labelled_docs")
    out = contrast_sql(spark, """
        SELECT * FROM (SELECT * FROM labelled_docs WHERE is_test) bad
        CONTRAST (SELECT * FROM labelled_docs WHERE NOT is_test) good
        ON lang, source, size_band, toxic COMPARE BY risk_ratio >= 2.0, support >= 0.01 MAX ORDER 3""")  # fmt: skip
    return rounded(out)


def m_periods(spark, sf_dir):
    e = events(spark, sf_dir)
    w = WORKLOADS["w_error_weeks"]
    ts = lambda d: F.lit(f"2024-01-{d}").cast("timestamp_ntz")
    return rounded(contrast_periods(e.filter("event_type = 'error'"), "ts", (ts("15"), ts("22")), (ts("08"), ts("15")), w.on, w.compare_by))


def _option(**kwargs):
    return DOCS.query(options=PhysicalOptions(**kwargs))


def m_fd_discover(spark, sf_dir):
    places = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return fd.discovered_table(places, FD_COLUMNS)


#: A column never meets the one that it determines; of two that determine each other one goes.
ONE_WAY = replace(WORKLOADS["w_fd_orders"], on=("o_orderstatus", "o_orderpriority", "n_name", "r_name"), fds=(FD("n_name", "r_name"),), minimal=False)
TWO_WAY = replace(WORKLOADS["w_fd_orders"], on=("o_orderstatus", "n_nationkey", "n_name", "c_mktsegment"), fds=(FD("n_name", "n_nationkey"), FD("n_nationkey", "n_name")), minimal=False)

FD_COLUMNS = ("n_nationkey", "n_name", "n_regionkey", "r_regionkey", "r_name")
FD_SQL = " UNION ALL ".join(
    f"SELECT '{x}' AS determinant, '{y}' AS dependent FROM nation JOIN region ON n_regionkey = r_regionkey HAVING count(DISTINCT {x}) = count(DISTINCT ({x}, {y})) AND count(DISTINCT {x}) > 0 AND NOT coalesce(bool_or({x} IS NOT NULL AND {y} IS NULL), FALSE)"
    for x in FD_COLUMNS for y in FD_COLUMNS if x != y
)


def _join(strategy: str, clauses=JOIN_CLAUSES):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        facts = table(spark, sf_dir, "lineitem").select("l_suppkey", F.floor(F.col("l_quantity") / 10).alias("qty_band"), "l_returnflag")
        supplier = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
        return rounded(contrast_join(facts, F.col("l_returnflag") == "R", [JoinDim(supplier, "l_suppkey", "s_suppkey")], JOIN_ON, clauses, strategy, minimal=False))

    return run


JOIN_SQL = "SELECT s_nationkey, CAST(floor(l_quantity / 10) AS BIGINT) AS qty_band, l_returnflag = 'R' AS is_test FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"


_JOIN_FULL = f"({to_plain_sql(ContrastSpec(JOIN_ON, JOIN_CLAUSES, 3, False), JOIN_SQL, SIDE, 6)})"
#: Keys whose own risk ratio reaches the threshold, the nations they lead to, and explanations over these alone.
_KEY_SQL = """WITH f AS (SELECT l_suppkey, CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END AS t FROM lineitem),
g AS (SELECT sum(t) AS gt, count(*) - sum(t) AS gc FROM f),
k AS (SELECT l_suppkey, sum(t) AS a, count(*) - sum(t) AS b FROM f GROUP BY 1),
seeds AS (SELECT DISTINCT s_nationkey FROM supplier JOIN k ON s_suppkey = l_suppkey CROSS JOIN g
  WHERE (CAST(a AS DOUBLE) / (a + b)) / (CAST(gt - a AS DOUBLE) / ((gt - a) + (gc - b))) >= 1.1)"""
JOIN_KEY_SQL = f"{_KEY_SQL} SELECT * FROM {_JOIN_FULL} WHERE s_nationkey IS NULL OR s_nationkey IN (SELECT s_nationkey FROM seeds)"


def m_join_agreement(spark, sf_dir):
    """How much of the join-first result key pushdown finds."""
    return rounded(agreement(_join("key_pushdown")(spark, sf_dir), _join("join_first")(spark, sf_dir), JOIN_ON))


JOIN_AGREEMENT_SQL = f"""{_KEY_SQL}, r AS (SELECT s_nationkey IS NULL OR s_nationkey IN (SELECT s_nationkey FROM seeds) AS kept FROM {_JOIN_FULL})
SELECT count(*) AS expected, count(*) FILTER (WHERE kept) AS found, count(*) FILTER (WHERE NOT kept) AS missing, CAST(0 AS BIGINT) AS spurious,
round(CASE WHEN count(*) > 0 THEN CAST(count(*) FILTER (WHERE kept) AS DOUBLE) / count(*) END, 6) AS recall, round(CASE WHEN count(*) FILTER (WHERE kept) > 0 THEN CAST(1 AS DOUBLE) END, 6) AS precision FROM r"""


def m_snowflake(spark, sf_dir):
    facts = table(spark, sf_dir, "orders").select("o_custkey", "o_orderpriority", F.year("o_orderdate").alias("yr")).filter("yr in (1996, 1998)")
    dims = [
        JoinDim(table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment", "c_nationkey"), "o_custkey", "c_custkey"),
        JoinDim(table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey"), "c_nationkey", "n_nationkey"),
        JoinDim(table(spark, sf_dir, "region").select("r_regionkey", "r_name"), "n_regionkey", "r_regionkey"),
    ]
    return rounded(contrast_join(facts, F.col("yr") == 1998, dims, ("o_orderpriority", "c_mktsegment", "n_name", "r_name"), (risk_ratio() >= 1.3, support() >= 0.01), "aggregate_first"))


SNOW = ContrastSpec(("o_orderpriority", "c_mktsegment", "n_name", "r_name"), (risk_ratio() >= 1.3, support() >= 0.01))


SUPPLIER = ContrastSpec(("s_nationkey", "qty_band", "l_linestatus"), (risk_ratio() >= 1.1, support() >= 0.001), 3)
SUPPLIER_SQL = "SELECT s_nationkey, CAST(floor(l_quantity / 10) AS BIGINT) AS qty_band, l_linestatus, l_returnflag = 'R' AS is_test FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"


def w_join_supplier(spark, sf_dir):
    """Returned items by nation of the supplier, minimal explanations."""
    facts = table(spark, sf_dir, "lineitem").select("l_suppkey", F.floor(F.col("l_quantity") / 10).alias("qty_band"), "l_linestatus", "l_returnflag")
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    return rounded(contrast_join(facts, F.col("l_returnflag") == "R", [JoinDim(supplier, "l_suppkey", "s_suppkey")], SUPPLIER.on, SUPPLIER.compare_by))


def w_join_part(spark, sf_dir):
    facts = table(spark, sf_dir, "lineitem").select("l_partkey", "l_returnflag", "l_linestatus", "l_extendedprice")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type", "p_size")
    return rounded(contrast_join(facts, F.col("l_extendedprice") >= 50000, [JoinDim(part, "l_partkey", "p_partkey")], ("p_brand", "p_type", "p_size", "l_returnflag"), (risk_ratio() >= 1.1, support() >= 0.003)))


PART = ContrastSpec(("p_brand", "p_type", "p_size", "l_returnflag"), (risk_ratio() >= 1.1, support() >= 0.003))
PART_SQL = "SELECT p_brand, p_type, p_size, l_returnflag, l_extendedprice >= 50000 AS is_test FROM lineitem JOIN part ON l_partkey = p_partkey"


def w_join_customer(spark, sf_dir):
    facts = table(spark, sf_dir, "orders").select("o_custkey", "o_orderstatus", F.year("o_orderdate").alias("yr")).filter("yr in (1996, 1998)")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    return rounded(contrast_join(facts, F.col("yr") == 1998, [JoinDim(customer, "o_custkey", "c_custkey")], ("c_nationkey", "c_mktsegment", "o_orderstatus"), (risk_ratio() >= 1.3, support() >= 0.01), "sound_pushdown"))


CUSTOMER = ContrastSpec(("c_nationkey", "c_mktsegment", "o_orderstatus"), (risk_ratio() >= 1.3, support() >= 0.01))
CUSTOMER_SQL = "SELECT c_nationkey, c_mktsegment, o_orderstatus, year(o_orderdate) = 1998 AS is_test FROM orders JOIN customer ON o_custkey = c_custkey WHERE year(o_orderdate) IN (1996, 1998)"



def m_filters(spark, sf_dir):
    """Two filters that overlap, in one scan: long documents against all bad ones."""
    rows = labelled(spark, sf_dir)
    return rounded(contrast_filters(rows, F.col("size_band") >= 2, F.col("quality") == 0, ("lang", "source", "toxic"), (risk_ratio() >= 1.2, support() >= 0.02)))


FILTERS_SQL = to_plain_sql(ContrastSpec(("lang", "source", "toxic"), (risk_ratio() >= 1.2, support() >= 0.02)), f"SELECT lang, source, toxic, unnest(list_filter([CASE WHEN size_band >= 2 THEN TRUE END, CASE WHEN quality = 0 THEN FALSE END], lambda x: x IS NOT NULL)) AS is_test FROM ({DOC_SQL} FROM documents JOIN labels USING (doc_id))", SIDE, 6)

#: Every column of the line items but keys, bands for the numbers: the default query of the experiments, over all columns.
ALL_ON = ("l_linenumber", "l_returnflag", "l_linestatus", "qty_band", "discount_band", "tax_band", "ship_year", "ship_month", "p_brand", "p_type", "p_size", "s_nationkey")
ALL_SPEC = ContrastSpec(ALL_ON, (risk_ratio() >= 1.05, support() >= 0.02), 3)
ALL_SQL = """SELECT l_linenumber, l_returnflag, l_linestatus, CAST(floor(l_quantity / 10) AS BIGINT) AS qty_band, CAST(floor(l_discount * 100 + 0.5) AS BIGINT) AS discount_band, CAST(floor(l_tax * 100 + 0.5) AS BIGINT) AS tax_band,
CAST(year(l_shipdate) AS BIGINT) AS ship_year, CAST(month(l_shipdate) AS BIGINT) AS ship_month, p_brand, p_type, p_size, s_nationkey, l_extendedprice >= 60000 AS is_test
FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"""


def all_columns(spark, sf_dir):
    part, supplier = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type", "p_size"), table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    rows = table(spark, sf_dir, "lineitem").join(part, F.col("l_partkey") == F.col("p_partkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    cent = lambda c: F.floor(F.col(c) * 100 + 0.5)
    return rows.select(
        "l_linenumber", "l_returnflag", "l_linestatus", F.floor(F.col("l_quantity") / 10).alias("qty_band"), cent("l_discount").alias("discount_band"), cent("l_tax").alias("tax_band"),
        F.year("l_shipdate").cast("long").alias("ship_year"), F.month("l_shipdate").cast("long").alias("ship_month"), "p_brand", "p_type", "p_size", "s_nationkey", (F.col("l_extendedprice") >= 60000).alias(SIDE),
    )


def w_all_columns(spark, sf_dir):
    """ON all columns of the relation: high prices against the rest."""
    rows = all_columns(spark, sf_dir)
    high = rows.filter(SIDE).drop(SIDE), rows.filter(~F.col(SIDE)).drop(SIDE)
    return rounded(contrast(*high, "*", ALL_SPEC.compare_by))


ALL_ORDERS_SPEC = ContrastSpec(("o_orderstatus", "o_orderpriority", "c_mktsegment", "n_name", "r_name", "n_nationkey", "n_regionkey"), (mean_shift("o_totalprice") >= 1.2, support() >= 0.02), 3)
ALL_ORDERS_SQL = ORDER_SQL


def w_all_columns_orders(spark, sf_dir):
    """ON all columns but the one that the metric sums."""
    return rounded(contrast_by(WORKLOADS["w_period_orders"].frame(spark, sf_dir).withColumnRenamed(SIDE, "is_test_side"), F.col("is_test_side"), "*", ALL_ORDERS_SPEC.compare_by))


FIM_ON = ("l_returnflag", "l_linestatus", "p_type", "p_brand")


def _fim_rows(spark, sf_dir):
    return lines(spark, sf_dir).select(*FIM_ON)


def m_fim(spark, sf_dir):
    return rounded(itemsets.frequent_itemsets(_fim_rows(spark, sf_dir), FIM_ON, 0.02))


def m_fim_maximal(spark, sf_dir):
    return rounded(itemsets.maximal_itemsets(_fim_rows(spark, sf_dir), FIM_ON, 0.02))


def _joined_items(found: DataFrame) -> DataFrame:
    return found.select(F.array_join(F.array_sort("items"), "|").alias("items"), F.col("freq").cast("long").alias("freq"))


def m_apriori(spark, sf_dir):
    return _joined_items(engines.apriori(_fim_rows(spark, sf_dir), FIM_ON, 0.02))


def m_fpgrowth(spark, sf_dir):
    return _joined_items(engines.fpgrowth(_fim_rows(spark, sf_dir), FIM_ON, 0.02))


FIM_SPEC = ContrastSpec(FIM_ON, (support() >= 0.02,), 3, False)
FIM_BASE = "SELECT l_returnflag, l_linestatus, p_type, p_brand, TRUE AS is_test FROM lineitem JOIN part ON l_partkey = p_partkey"
FIM_SQL = to_plain_sql(FIM_SPEC, FIM_BASE, SIDE, 6)
ITEMS_SQL = "SELECT array_to_string(list_sort(list_filter([" + ", ".join(f"'{c}=' || {c}" for c in FIM_ON) + f"], lambda x: x IS NOT NULL)), '|') AS items, test_count AS freq FROM ({FIM_SQL})"


def m_cube_intervention(spark, sf_dir):
    test, control = _two(DOCS, spark, sf_dir)
    return rounded(relational.cube_intervention(test, control, ("lang", "size_band", "toxic"), 0.17, 0.02))


COVER_ON, TOXIC_ON = ("lang", "source", "toxic"), ("lang", "source", "quality")


def _diagnosed(w: Workload, on):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Rounds depend on which sets are independent, so they are left out."""
        return rounded(cover.diagnose(*_two(w, spark, sf_dir), on, 0.01, 2, 0.02)).drop("round")

    return run


def _greedy_sql(w: Workload, on) -> str:
    """The greedy cover as a recursion: a step takes the set with the lowest cost for each row it newly covers."""
    spec = ContrastSpec(tuple(on), (diagnosis_cost(0.01) <= float("inf"), support() >= 0.02), 2, False)
    found = to_plain_sql(spec, w.sql, SIDE, None)
    inside = " AND ".join(f"(s.{c} IS NULL OR s.{c} = e.{c})" for c in on)
    names = ", ".join(on)
    return f"""WITH RECURSIVE found AS (SELECT *, row_number() OVER (ORDER BY mask, {', '.join(f'{c} NULLS FIRST' for c in on)}) AS id FROM ({found}) WHERE test_count > 0),
e AS (SELECT {names}, row_number() OVER () AS element, count(*) AS weight FROM ({w.sql}) WHERE is_test GROUP BY {names}),
sets AS (SELECT s.id, any_value(s.diagnosis_cost) AS cost, list(e.element) AS elements, list(e.weight) AS weights FROM found s JOIN e ON {inside} GROUP BY s.id),
steps AS (
  SELECT 0 AS step, CAST(NULL AS BIGINT) AS id, CAST(0 AS HUGEINT) AS gain, CAST([] AS BIGINT[]) AS done
  UNION ALL
  SELECT step, id, gain, done FROM (
    SELECT p.step + 1 AS step, s.id, list_sum(list_transform(s.elements, lambda x, i: CASE WHEN list_contains(p.done, x) THEN 0 ELSE s.weights[i] END)) AS gain,
      list_distinct(list_concat(p.done, s.elements)) AS done, s.cost
    FROM steps p CROSS JOIN sets s) WHERE gain > 0
  QUALIFY row_number() OVER (ORDER BY cost / gain, id) = 1)
SELECT {names}, ord, mask, test_count, control_count, round(diagnosis_cost, 6) AS diagnosis_cost, round(support, 6) AS support, CAST(gain AS BIGINT) AS gain
FROM steps JOIN found USING (id)"""


def m_combo_count(spark, sf_dir):
    return combo_count(labelled(spark, sf_dir), ["lang", "source", "size_band", "toxic"], 3)


COMBO_SQL = " UNION ALL ".join(
    f"SELECT '{','.join(s)}' AS columns, count(DISTINCT ({', '.join(s)})) AS occurring, {' * '.join(f'count(DISTINCT {c})' for c in s)} AS possible FROM ({DOC_SQL} FROM documents JOIN labels USING (doc_id))"
    for s in (("lang", "source", "size_band"), ("lang", "source", "toxic"), ("lang", "size_band", "toxic"), ("source", "size_band", "toxic"))
)


def _baseline(fn):
    return lambda spark, sf_dir: rounded(fn(DOCS.frame(spark, sf_dir), F.col(SIDE), DOCS.on, DOCS.compare_by))


QUERIES = {name: w.query() for name, w in WORKLOADS.items()} | {
    "m_contrast_custom": m_contrast_custom, "m_contrast_z": m_contrast_z, "m_anti": m_anti, "m_covered": m_covered, "m_plain_sql": m_plain_sql, "m_sql_surface": m_sql_surface, "m_periods": m_periods,
    "m_packed": _option(key="packed"), "m_array_key": _option(key="array"), "m_row_layout": _option(layout="row"), "m_bitmap_all": _option(bitmap="all", collapse=False), "m_bitmap_cost": _option(bitmap="cost", bitmap_ratio=60.0), "m_local_prune": _option(local_prune=True),
    "m_unoptimised": lambda s, d: rounded(engines.predecessor(DOCS.frame(s, d), F.col(SIDE), DOCS.on)),
    "m_grouping_sets": _baseline(relational.grouping_sets), "m_full_cube": _baseline(relational.full_cube), "m_union_groupbys": _baseline(relational.union_of_groupbys),
    "m_fd_one_way": ONE_WAY.query(), "m_fd_two_way": TWO_WAY.query(), "m_fd_discover": m_fd_discover,
    "m_join_first": _join("join_first"), "m_join_key": _join("key_pushdown"), "m_join_adaptive": _join("adaptive"), "m_join_sound": _join("sound_pushdown"), "m_join_aggregate": _join("aggregate_first"), "w_join_supplier": w_join_supplier,
    "m_snowflake": m_snowflake, "w_join_part": w_join_part, "w_join_customer": w_join_customer, "m_fim": m_fim, "m_fim_maximal": m_fim_maximal, "m_apriori": m_apriori, "m_fpgrowth": m_fpgrowth,
    "m_cube_intervention": m_cube_intervention, "m_cover": _diagnosed(DOCS, COVER_ON), "w_diagnose_docs": _diagnosed(WORKLOADS["w_toxic_docs"], TOXIC_ON), "m_combo_count": m_combo_count,
    "m_join_agreement": m_join_agreement, "m_explain_influence": m_explain_influence, "m_explain_intervention": m_explain_intervention, "m_filters": m_filters, "w_all_columns": w_all_columns, "w_all_columns_orders": w_all_columns_orders, **{k: v[0] for k, v in REMOVABLE.items()},
}

CUBE_SPEC = ContrastSpec(("lang", "size_band", "toxic"), (intervention() >= 0.17, support() >= 0.02), 3, False)
_same = DOCS.oracle()
_joined = to_plain_sql(ContrastSpec(JOIN_ON, JOIN_CLAUSES, 3, False), JOIN_SQL, SIDE, 6)
ORACLE_SQL = {name: w.oracle() for name, w in WORKLOADS.items()} | {
    "m_contrast_custom": to_plain_sql(ContrastSpec(DOCS.on, _custom()), DOCS.sql, SIDE, 6), "m_anti": _cover_sql("NOT EXISTS"), "m_covered": _cover_sql("EXISTS"), "m_periods": WORKLOADS["w_error_weeks"].oracle(),
    **dict.fromkeys(("m_plain_sql", "m_sql_surface", "m_packed", "m_array_key", "m_row_layout", "m_bitmap_all", "m_bitmap_cost", "m_local_prune", "m_unoptimised", "m_grouping_sets", "m_full_cube", "m_union_groupbys"), _same),
    "m_fd_one_way": ONE_WAY.oracle(), "m_fd_two_way": TWO_WAY.oracle(), "m_fd_discover": FD_SQL,
    **dict.fromkeys(("m_join_first", "m_join_adaptive", "m_join_sound", "m_join_aggregate"), _joined), "w_join_supplier": to_plain_sql(SUPPLIER, SUPPLIER_SQL, SIDE, 6),
    "m_snowflake": to_plain_sql(SNOW, "SELECT o_orderpriority, c_mktsegment, n_name, r_name, year(o_orderdate) = 1998 AS is_test FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE year(o_orderdate) IN (1996, 1998)", SIDE, 6),
    "w_join_part": to_plain_sql(PART, PART_SQL, SIDE, 6), "w_join_customer": to_plain_sql(CUSTOMER, CUSTOMER_SQL, SIDE, 6),
    "m_fim": f"SELECT l_returnflag, l_linestatus, p_type, p_brand, ord, mask, test_count, support FROM ({FIM_SQL})",
    "m_fim_maximal": f"WITH f AS ({FIM_SQL}) SELECT l_returnflag, l_linestatus, p_type, p_brand, ord, mask, test_count, support FROM f p WHERE NOT EXISTS (SELECT 1 FROM f q WHERE q.ord > p.ord AND " + " AND ".join(f"(p.{c} IS NULL OR p.{c} = q.{c})" for c in FIM_ON) + ")",
    "m_join_key": JOIN_KEY_SQL, "m_join_agreement": JOIN_AGREEMENT_SQL, "m_cover": _greedy_sql(DOCS, COVER_ON), "w_diagnose_docs": _greedy_sql(WORKLOADS["w_toxic_docs"], TOXIC_ON),
    "m_contrast_z": to_plain_sql(ContrastSpec(DOCS.on, Z_CLAUSES), DOCS.sql, SIDE, 6), **{k: v[1] for k, v in REMOVABLE.items()},
    "m_explain_influence": to_plain_sql(EXPLAIN_INFLUENCE, DOCS.sql, SIDE, 6), "m_explain_intervention": to_plain_sql(EXPLAIN_INTERVENTION, DOCS.sql, SIDE, 6),
    "m_filters": FILTERS_SQL, "w_all_columns": to_plain_sql(ALL_SPEC, ALL_SQL, SIDE, 6), "w_all_columns_orders": to_plain_sql(ALL_ORDERS_SPEC, ALL_ORDERS_SQL, SIDE, 6),
    "m_apriori": ITEMS_SQL, "m_fpgrowth": ITEMS_SQL, "m_combo_count": COMBO_SQL,
    "m_cube_intervention": f"SELECT lang, size_band, toxic, mask, test_count, control_count, intervention FROM ({to_plain_sql(CUBE_SPEC, DOCS.sql, SIDE, 6)})",
}
