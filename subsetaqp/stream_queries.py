"""Streaming operators over ``events``, each with the batch statement that says the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import fixtures as X
from .sources.workspace import fresh, table
from .streaming import streams as S

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
PARTS = 4


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream of a few files in order."""
    key = (spark.sparkContext.applicationId, sf_dir, "events-stream")
    rows = table(spark, sf_dir, "events")
    if key not in X._made:
        n = rows.count()
        X._made[key] = (S.copies(rows.withColumn("_part", F.least(F.expr(f"event_id * {PARTS} div {max(n, 1)}"), F.lit(PARTS - 1))), PARTS, "event_id"), rows.schema)
    path, schema = X._made[key]
    return S.with_event_time(S.read_stream(spark, path, schema))


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = events(spark, sf_dir).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return S.to_table(out, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


SQL["stream_tumbling"] = "select date_trunc('hour', ts) as start, event_type, count(*) as n from events group by all"


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = events(spark, sf_dir).groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count("*").alias("n"))
    return S.to_table(out, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


SQL["stream_sliding"] = "select time_bucket(interval '15 minutes', ts) - k * interval '15 minutes' as start, count(*) as n from events, range(4) t(k) group by 1"


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user end 30 minutes after the last event; a long watermark keeps all."""
    e = events(spark, sf_dir)
    out = e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return S.to_table(out, "complete").select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


SQL["stream_session"] = "with a as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval '30 minutes' then 0 else 1 end as fresh from events), b as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from a) select user_id, min(ts) as start, count(*) as n from b group by user_id, k"


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event twice, once out."""
    e = events(spark, sf_dir).withWatermark("ts", "1 hour")
    out = e.withColumn("twice", F.explode(F.array(F.lit(1), F.lit(2)))).drop("twice").dropDuplicatesWithinWatermark(["event_id"])
    return S.to_table(out).groupBy("event_type").agg(F.count("*").alias("n"))


SQL["stream_dedup"] = "select event_type, count(*) as n from events group by 1"


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = table(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"])
    out = events(spark, sf_dir).join(customers, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment")
    return S.to_table(out).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


SQL["stream_static_join"] = "select c_mktsegment, count(*) as n from events join customer on user_id = c_custkey group by 1"


def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within ten minutes after a view of the same user."""
    e = events(spark, sf_dir)
    v = e.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("ts").alias("seen"), F.col("event_id").alias("view_id")).withWatermark("seen", "1 day")
    p = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bought"), "event_id").withWatermark("bought", "1 day")
    out = v.join(p, F.expr("u = user_id and bought >= seen and bought <= seen + interval 10 minutes")).select("view_id", "event_id")
    return S.to_table(out)


SQL["stream_interval_join"] = "select v.event_id as view_id, p.event_id from events v join events p on v.user_id = p.user_id and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 10 minutes"


def stream_watermark(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hours closed by a watermark of one hour. The last file repeats the events of all but the last day: all too late, so none counts.

    Rows are late by the watermark of the batch before, so the last event comes in a batch of its own in between.
    """
    rows = table(spark, sf_dir, "events")
    last = rows.agg(F.max("ts"), F.max("event_id")).first()
    late = rows.where(F.col("ts") < F.lit(last[0]) - F.expr("interval 1 day"))
    parts = rows.withColumn("_part", (F.col("event_id") == last[1]).cast("int")).unionByName(late.withColumn("_part", F.lit(2)))
    path = S.copies(parts, 3, "event_id")
    out = S.with_event_time(S.read_stream(spark, path, rows.schema)).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return S.to_table(out).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


SQL["stream_watermark"] = "select date_trunc('hour', ts) as start, count(*) as n from events group by 1 having date_trunc('hour', ts) + interval 2 hour <= (select max(ts) from events)"


def stream_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running counts by key; the last of each."""
    return _state(spark, sf_dir)


def _state(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = fresh(spark, "state")

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{rows}/batch={batch_id}")

    counted = S.running_counts(events(spark, sf_dir), "event_type")
    S.finish(counted.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", fresh(spark, "state-checkpoint")))
    return spark.read.parquet(f"{rows}/batch=*").groupBy(F.col("key").alias("event_type")).agg(F.max("occ").alias("n"))


SQL["stream_state"] = SQL["stream_dedup"]


def _ingested(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh(spark, "stream-map")
    stream = events(spark, sf_dir).withColumn("seg_id", F.expr("event_id div 100"))
    S.stream_map(stream, ["event_type"], path, fresh(spark, "stream-map-checkpoint"))
    return S.read_map(spark, path)


def stream_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ingested(spark, sf_dir)


SQL["stream_map"] = "select 'event_type' as \"column\", event_type as value, event_id // 100 as seg_id, count(*) as occ from events group by all"


def stream_approx(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A count over the ingested map: arriving segments are drawable at once, and one predicate has a bound of zero."""
    from .plans.api import approx

    rows = X.layout(spark, sf_dir, "E")
    job = approx(rows, _ingested(spark, sf_dir), rows.groupBy("seg_id").agg(F.count("*").alias("rows"))).where(event_type="purchase").count().ratio(0.2)
    return job.run().select(F.round("estimate", 4).alias("estimate"), F.round("bound", 4).alias("bound"))


SQL["stream_approx"] = "select count(*)::double as estimate, 0.0::double as bound from events where event_type = 'purchase'"
Q |= {k: v for k, v in list(globals().items()) if k.startswith("stream_")}
