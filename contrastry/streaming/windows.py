"""Tagged counts over a stream of events: windows, late rows, duplicates, running state, decayed state, contrast of neighbouring batches.

Every query reads files in order, one a batch, and drains them; its sink is a Parquet table in the
shared folder, written by foreachBatch under the batch's number, so a batch that runs again replaces
its own rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..functions.metrics import risk_ratio, support
from ..operators.contrast import contrast
from ..plans.plainsql import to_plain_sql
from ..sources.shared import new_folder, ship
from ..spec import ContrastSpec
from ..workloads import rounded, table

PARTS, DAY = 3, 86_400.0


def event_files(spark: SparkSession, sf_dir: str) -> str:
    """Events in files by time: the first file has the earliest. Files are written one after another, as the source reads them in that order."""
    e = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    path = new_folder(spark, "events")
    low, high = e.agg(F.min(F.unix_seconds("ts")), F.max(F.unix_seconds("ts"))).first()
    if low is None:
        e.write.parquet(path)
        return path
    step = (high - low) / PARTS + 1
    for k in range(PARTS):
        inside = (F.unix_seconds("ts") >= low + k * step) & (F.unix_seconds("ts") < low + (k + 1) * step)
        # A file a part, as these tables are small; a real stream brings its own files, and any number may make a batch.
        e.filter(inside).coalesce(1).write.mode("append").parquet(path)
    return path


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = event_files(spark, sf_dir)
    return spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", 1).parquet(path)


def drained(df: DataFrame, mode: str, finish: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Run a streaming frame (mode append or update) over all files there are; the rows of all batches, as finish reduces them."""
    spark = df.sparkSession
    out = new_folder(spark, "stream-out")

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{out}/batch={number:08d}/rows")

    run = df.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", new_folder(spark, "stream-state")).trigger(availableNow=True).start()
    run.awaitTermination()
    schema = df.schema.add("batch", "long")
    rows = spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(out)
    return (finish(rows) if finish else rows).drop("batch")


def latest(*keys: str) -> Callable[[DataFrame], DataFrame]:
    """Of updates of a key the last."""
    return lambda rows: rows.groupBy(*keys).agg(F.max_by(F.struct(*[c for c in rows.columns if c not in keys]), "batch").alias("r")).select(*keys, "r.*")


def text_time(c: str):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


def s_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(rows.select(text_time("window.start").alias("day"), "event_type", "n"), "update", latest("day", "event_type"))


def s_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("event_type") == "error").alias("errors"))
    return drained(rows.select(text_time("window.start").alias("day"), "n", "errors"), "update", latest("day"))


def s_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions that end after six hours of silence, emitted and forgotten once the watermark has passed their end."""
    rows = stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained(rows.select("user_id", text_time("session_window.start").alias("start"), "n"), "append")


def s_watermark_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows that the watermark has closed, emitted once; what it keeps open at the end is not."""
    rows = stream(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return drained(rows.select(text_time("window.start").alias("day"), "n"), "append")


def s_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event arrives twice; repeats within the watermark's reach go, what is left is counted by type."""
    rows = stream(spark, sf_dir)
    twice = rows.unionAll(rows).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(twice.select("event_id", "event_type"), "append", lambda r: r.groupBy("event_type").agg(F.count(F.lit(1)).alias("n")).withColumn("batch", F.lit(0)))


def _running(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    errors, n = state.get if state.exists else (0, 0)
    for f in frames:
        errors += int((f["event_type"] == "error").sum())
        n += len(f)
    state.update((errors, n))
    yield pd.DataFrame({"user_mod": [key[0]], "errors": [errors], "n": [n]})


def s_stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running error counts by user group in custom state; of each group the last update."""
    ship(spark)
    rows = stream(spark, sf_dir).select((F.col("user_id") % 10).alias("user_mod"), "event_type")
    state = rows.groupBy("user_mod").applyInPandasWithState(_running, "user_mod long, errors long, n long", "errors long, n long", "update", GroupStateTimeout.NoTimeout)
    return drained(state, "update", latest("user_mod"))


def s_stream_contrast(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Batch by batch the contrast of its rows with those of the batch before, on event type and user group."""
    out, before = new_folder(spark, "stream-contrast"), new_folder(spark, "stream-before")
    on = ["event_type", "user_mod"]

    def step(batch: DataFrame, number: int) -> None:
        rows = batch.select("event_type", (F.col("user_id") % 10).alias("user_mod"))
        rows.write.mode("overwrite").parquet(f"{before}/{number:08d}")
        if number:
            session = batch.sparkSession
            found = contrast(session.read.parquet(f"{before}/{number:08d}"), session.read.parquet(f"{before}/{number - 1:08d}"), on, [risk_ratio() >= 1.05, support() >= 0.01], 2, False)
            found.withColumn("step", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{out}/{number:08d}")

    stream(spark, sf_dir).writeStream.foreachBatch(step).option("checkpointLocation", new_folder(spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    schema = "event_type string, user_mod long, ord int, mask long, test_count long, control_count long, risk_ratio double, support double, step long"
    return rounded(spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(out))


class _Decay(StatefulProcessor):
    """Error weight of a user group that halves every day, as of the newest event seen."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("weight", "newest double, errors double, rows double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        newest, errors, n = self.state.get() if self.state.exists() else (None, 0.0, 0.0)
        for f in rows:
            at = float(f["at"].max())
            top = at if newest is None else max(newest, at)
            fade = 0.0 if newest is None else 0.5 ** ((top - newest) / DAY)
            weight = 0.5 ** ((top - f["at"].to_numpy("float64")) / DAY)
            errors, n, newest = errors * fade + float(weight[(f["event_type"] == "error").to_numpy()].sum()), n * fade + float(weight.sum()), top
        self.state.update((newest, errors, n))
        yield pd.DataFrame({"user_mod": [key[0]], "newest": [newest], "errors": [errors], "rows": [n]})

    def close(self) -> None:
        pass


def s_decayed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Error and event weights by user group, halved every day up to the group's newest event; of each group the last update."""
    ship(spark)
    rows = stream(spark, sf_dir).select((F.col("user_id") % 10).alias("user_mod"), F.unix_seconds("ts").cast("double").alias("at"), "event_type")
    provider, before = "spark.sql.streaming.stateStore.providerClass", spark.conf.get("spark.sql.streaming.stateStore.providerClass", None)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        state = rows.groupBy("user_mod").transformWithStateInPandas(_Decay(), "user_mod long, newest double, errors double, rows double", "update", "none")
        return rounded(drained(state, "update", latest("user_mod")), 4)
    finally:
        spark.conf.set(provider, before) if before is not None else spark.conf.unset(provider)


QUERIES = {"s_decayed": s_decayed, "s_tumbling": s_tumbling, "s_sliding": s_sliding, "s_session": s_session, "s_watermark_late": s_watermark_late, "s_dedup": s_dedup, "s_stateful": s_stateful, "s_stream_contrast": s_stream_contrast}
_DAY = "strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S')"
_STEPS = f"(SELECT *, CAST(floor((epoch(ts) - lo) / ((hi - lo) / {PARTS}.0 + 1)) AS BIGINT) AS step FROM (SELECT *, user_id % 10 AS user_mod, floor(min(epoch(ts)) OVER ()) AS lo, floor(max(epoch(ts)) OVER ()) AS hi FROM events))"
_STREAM_ON = ("event_type", "user_mod")
_STREAM_SPEC = ContrastSpec(_STREAM_ON, (risk_ratio() >= 1.05, support() >= 0.01), 2, False)
ORACLE_SQL = {
    "s_decayed": "WITH e AS (SELECT user_id % 10 AS user_mod, floor(epoch(ts)) AS sec, event_type FROM events), m AS (SELECT user_mod, max(sec) AS newest FROM e GROUP BY 1) SELECT user_mod, round(CAST(newest AS DOUBLE), 4) AS newest, round(sum(CASE WHEN event_type = 'error' THEN power(0.5, (newest - sec) / 86400.0) ELSE 0 END), 4) AS errors, round(sum(power(0.5, (newest - sec) / 86400.0)), 4) AS rows FROM e JOIN m USING (user_mod) GROUP BY user_mod, newest",
    "s_stream_contrast": " UNION ALL ".join(f"SELECT *, CAST({k} AS BIGINT) AS step FROM ({to_plain_sql(_STREAM_SPEC, f'SELECT event_type, user_mod, step = {k} AS is_test FROM {_STEPS} WHERE step IN ({k}, {k - 1})', digits=6)})" for k in range(1, PARTS)),
    "s_tumbling": f"SELECT {_DAY} AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "s_sliding": "SELECT strftime(d, '%Y-%m-%d %H:%M:%S') AS day, count(*) AS n, count(*) FILTER (WHERE event_type = 'error') AS errors FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS d, event_type FROM events) GROUP BY 1",
    "s_session": "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, k HAVING max(ts) + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)",
    "s_dedup": "SELECT event_type, count(*) AS n FROM events GROUP BY 1",
    "s_stateful": "SELECT user_id % 10 AS user_mod, count(*) FILTER (WHERE event_type = 'error') AS errors, count(*) AS n FROM events GROUP BY 1",
    "s_watermark_late": f"SELECT {_DAY} AS day, count(*) AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 DAY FROM events) GROUP BY 1",
}
