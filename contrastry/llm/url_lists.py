"""URL filters with dated list entries: validity intervals and an as-of join at fetch time.

A list is a table of dated entries (rule, day, action add or remove); a rule is a domain that stands
for itself and everything below it. Consecutive entries of a rule make validity intervals
[day, next day). A capture is evaluated against the rules that were active on its fetch day: its host
is unfolded into all its domain suffixes, and suffix and day are joined with the intervals. Days are
cut into periods so that a rule with a long history or a host with a third of all captures is dealt
over many keys; intervals of one rule are disjoint, so a capture meets each of its suffixes once.

Defined results: one row for each distinct capture (page_id, url, fetch_day) with its number of rows;
null or unparsable urls have host '' and are never blocked; entries with null rule, day or action do
not count; of entries of one rule and day a removal wins; empty tables give no rows or no blocks;
other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table

HOST = r"^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)"
PERIOD_DAYS = 30


def host_of(url: Column) -> Column:
    return F.regexp_extract(F.lower(F.coalesce(url, F.lit(""))), HOST, 1)


def suffixes(host: Column) -> Column:
    """All domain suffixes of a host, the host first."""
    parts = F.split(host, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, i, F.size(parts)), "."))


def intervals(entries: DataFrame) -> DataFrame:
    """rule, start and until (exclusive; null: still valid) of the additions among dated entries (rule, day, action)."""
    known = entries.filter("rule is not null and day is not null and action in ('add', 'remove')").groupBy("rule", "day").agg(F.max("action").alias("action"))
    following = F.lead("day").over(Window.partitionBy("rule").orderBy("day"))
    return known.select("rule", F.col("day").alias("start"), following.alias("until"), "action").filter("action = 'add'").select("rule", "start", "until")


def evaluate(captures: DataFrame, entries: DataFrame) -> DataFrame:
    """page_id, url, host, fetch_day, captures, blocked, n_rules (active ones that match) and rule (the longest) of captures (page_id, url, fetch_day)."""
    rows = captures.groupBy("page_id", "url", "fetch_day").agg(F.count(F.lit(1)).alias("captures")).withColumn("host", host_of(F.col("url")))
    last = captures.agg(F.max("fetch_day")).first()[0] or 0
    valid = intervals(entries).withColumn("until", F.coalesce("until", F.lit(last + 1))).filter("until > start")
    valid = valid.select("rule", "start", "until", F.explode(F.sequence(F.floor(F.col("start") / PERIOD_DAYS), F.floor((F.col("until") - 1) / PERIOD_DAYS))).alias("period"))
    asked = rows.filter("host != ''").select("page_id", "url", "fetch_day", F.floor(F.col("fetch_day") / PERIOD_DAYS).alias("period"), F.explode(suffixes(F.col("host"))).alias("rule"))
    hits = asked.join(valid, ["rule", "period"]).filter("fetch_day >= start and fetch_day < until")
    hits = hits.groupBy("page_id", "url", "fetch_day").agg(F.count(F.lit(1)).alias("n_rules"), F.max(F.struct(F.length("rule").alias("n"), "rule")).alias("longest"))
    hits = hits.select(F.col("page_id").alias("h_page"), F.col("url").alias("h_url"), F.col("fetch_day").alias("h_day"), "n_rules", F.col("longest.rule").alias("rule"))
    same = F.col("page_id").eqNullSafe(F.col("h_page")) & (F.col("url") == F.col("h_url")) & F.col("fetch_day").eqNullSafe(F.col("h_day"))
    joined = rows.join(hits, same, "left")
    return joined.select("page_id", "url", "host", "fetch_day", "captures", F.col("n_rules").isNotNull().alias("blocked"), F.coalesce("n_rules", F.lit(0)).alias("n_rules"), "rule")


def sample_list(pages: DataFrame) -> DataFrame:
    """A dated list over the domains of pages, made from digests of their names: some are added, removed and added again."""
    rules = pages.select(host_of(F.col("url")).alias("host")).filter("host != ''").distinct().select(F.explode(suffixes(F.col("host"))).alias("rule")).filter(F.contains("rule", F.lit("."))).distinct()
    number = F.conv(F.substring(F.md5("rule"), 1, 2), 16, 10).cast("int")
    dated = rules.withColumn("k", number).filter("k % 3 = 0").withColumn("first", F.col("k") * 7 % 200)
    steps = F.array(F.struct(F.col("first").alias("day"), F.lit("add").alias("action")), F.struct((F.col("first") + 20 + F.col("k") % 50).alias("day"), F.lit("remove").alias("action")), F.struct((F.col("first") + 120).alias("day"), F.lit("add").alias("action")))
    return dated.select("rule", F.explode(steps).alias("s")).select("rule", "s.day", "s.action")


def op8_url_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page, fetched on day page_id % 366, against the dated list of sample_list."""
    pages = table(spark, sf_dir, "pages")
    captures = pages.select("page_id", "url", F.pmod("page_id", F.lit(366)).alias("fetch_day"))
    return evaluate(captures, sample_list(pages))


ORACLE_SQL = {
    "op8_url_lists": r"""
WITH p AS (
  SELECT page_id, url, page_id % 366 AS fetch_day, count(*) AS captures,
         coalesce(regexp_extract(lower(url), '^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)', 1), '') AS host
  FROM pages GROUP BY page_id, url),
sfx AS (
  SELECT DISTINCT host, array_to_string(list_slice(string_split(host, '.'), i, len(string_split(host, '.'))), '.') AS rule
  FROM (SELECT DISTINCT host FROM p WHERE host <> '') h, generate_series(1, 100) g(i) WHERE i <= len(string_split(host, '.'))),
rules AS (
  SELECT rule, k, (k * 7) % 200 AS d FROM (
    SELECT DISTINCT rule, CAST('0x' || substr(md5(rule), 1, 2) AS INTEGER) AS k FROM sfx WHERE contains(rule, '.')) WHERE k % 3 = 0),
valid AS (
  SELECT rule, d AS a, d + 20 + k % 50 AS b FROM rules UNION ALL SELECT rule, d + 120, 100000 FROM rules),
hits AS (
  SELECT p.page_id, p.url, count(*) AS n_rules, arg_max(v.rule, length(v.rule)) AS rule
  FROM p JOIN sfx USING (host) JOIN valid v ON v.rule = sfx.rule AND fetch_day >= a AND fetch_day < b GROUP BY 1, 2)
SELECT p.page_id, p.url, p.host, p.fetch_day, p.captures, h.n_rules IS NOT NULL AS blocked, coalesce(h.n_rules, 0) AS n_rules, h.rule
FROM p LEFT JOIN hits h ON p.page_id = h.page_id AND p.url = h.url""",
}
