"""Streams of events, drained by an availableNow trigger; each returns a table equal to a batch run over the same rows."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.operators.distance import distance_field
from ontorank.oracles import USER_DISTANCE
from ontorank.plans.draws import draw_concepts
from ontorank.session import shared_dir
from ontorank.sources import collections as C
from ontorank.sources import ontologies as S
from ontorank.sources.tables import table

STREAMS: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def stream(sql: str | None = None):
    def add(f):
        STREAMS[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream; ts as the timestamp type that watermarks take."""
    schema = table(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", 8).parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, mode: str) -> DataFrame:
    """What the stream has written once its input is read, always to Parquet in the shared folder.

    append: its rows. complete: the last batch's table. update: every batch's changed rows, later ones for a key among them.
    A batch that is repeated overwrites its own folder.
    """
    spark = df.sparkSession
    where = f"{shared_dir(spark)}/s{uuid.uuid4().hex[:12]}"
    writer = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{where}-state")
    if mode == "append":
        writer.format("parquet").option("path", where).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(where)
    written: list[int] = []

    def write(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{where}/{i}")
        written.append(i)

    writer.foreachBatch(write).start().awaitTermination()
    paths = [f"{where}/{i}" for i in (written[-1:] if mode == "complete" else sorted(set(written)))]
    return spark.read.schema(df.schema).parquet(*paths) if paths else spark.createDataFrame([], df.schema)


def at(c) -> F.Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


@stream("SELECT event_id, user_id FROM events WHERE event_type = 'purchase'")
def stream_file(spark, sf_dir):
    return drained(events(spark, sf_dir).where("event_type = 'purchase'").select("event_id", "user_id"), "append")


@stream("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    out = drained(events(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n")), "complete")
    return out.select(at("window.start").alias("start"), "event_type", "n")


@stream("SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts) + INTERVAL 12 HOUR * (hour(ts) // 12), date_trunc('day', ts) + INTERVAL 12 HOUR * (hour(ts) // 12) - INTERVAL 12 HOUR]) AS s FROM events) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    out = drained(events(spark, sf_dir).groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count(F.lit(1)).alias("n")), "complete")
    return out.select(at("window.start").alias("start"), "n")


@stream("""SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (
  SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (
    SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, session""")
def stream_session(spark, sf_dir):
    out = drained(events(spark, sf_dir).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n")), "complete")
    return out.select("user_id", at("session_window.start").alias("start"), "n")


@stream("SELECT strftime(day, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT date_trunc('day', ts) AS day FROM events) WHERE day + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY 1")
def stream_watermark_late(spark, sf_dir):
    """Append mode: only windows that the watermark has passed; those still open aren't emitted."""
    out = drained(events(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n")), "append")
    return out.select(at("window.start").alias("start"), "n")


@stream("SELECT user_id, event_type, count(*) AS n FROM (SELECT DISTINCT user_id, event_type, json_extract_string(props, '$.k') AS k FROM events) GROUP BY ALL")
def stream_dedup(spark, sf_dir):
    e = events(spark, sf_dir).select("ts", "user_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    once = drained(e.withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["user_id", "event_type", "k"]), "append")
    return once.groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))


@stream("SELECT event_id, c_mktsegment AS segment FROM events JOIN customer ON user_id = c_custkey")
def stream_static_join(spark, sf_dir):
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return drained(events(spark, sf_dir).join(c, "user_id").select("event_id", "segment"), "append")


@stream("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def stream_stream_join(spark, sf_dir):
    a = events(spark, sf_dir).where("event_type = 'click'").withWatermark("ts", "1 hour").select(F.col("event_id").alias("a"), F.col("user_id").alias("au"), F.col("ts").alias("at"))
    b = events(spark, sf_dir).where("event_type = 'purchase'").withWatermark("ts", "1 hour").select(F.col("event_id").alias("b"), F.col("user_id").alias("bu"), F.col("ts").alias("bt"))
    return drained(a.join(b, F.expr("au = bu AND bt BETWEEN at AND at + INTERVAL 1 HOUR")).select("a", "b"), "append")


@stream("SELECT user_id, count(DISTINCT json_extract_string(props, '$.k')) AS n FROM events GROUP BY user_id")
def stream_stateful(spark, sf_dir):
    """Each user's different values: a state of one flag for each user and value, which tells when it is seen first."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if not state.exists:
            state.update((True,))
            yield pd.DataFrame({"user_id": [key[0]], "fresh": [int(key[1] is not None)]})

    e = events(spark, sf_dir).select("user_id", F.get_json_object("props", "$.k").alias("k"))
    out = drained(e.groupBy("user_id", "k").applyInPandasWithState(update, "user_id long, fresh long", "seen boolean", "append", "NoTimeout"), "append")
    return out.groupBy("user_id").agg(F.sum("fresh").alias("n"))


@stream("SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def stream_foreach_batch(spark, sf_dir):
    where = f"{shared_dir(spark)}/each-{uuid.uuid4().hex}"
    writer = events(spark, sf_dir).writeStream.foreachBatch(lambda df, i: df.groupBy("event_type").agg(F.count(F.lit(1)).alias("n")).write.mode("append").parquet(where))
    writer.trigger(availableNow=True).option("checkpointLocation", f"{where}-state").start().awaitTermination()
    return spark.read.parquet(where).groupBy("event_type").agg(F.sum("n").alias("n"))


@stream(USER_DISTANCE)
def stream_user_distance(spark, sf_dir):
    """A standing relevance query over users: new events lower a user's distances, nothing is precomputed for documents."""
    o = S.activity(spark, sf_dir)
    q = draw_concepts(C.users(spark, sf_dir).postings.select("concept_id").distinct(), 1, 3)
    field = distance_field(o, q).select("origin", "concept_id", "dist")
    e = events(spark, sf_dir).select("user_id", S.concept_id(F.concat(F.lit("act:"), "event_type", F.lit("|"), F.get_json_object("props", "$.k"))).alias("concept_id"))
    near = drained(e.join(field, "concept_id").groupBy("user_id", "origin").agg(F.min("dist").alias("dist")), "complete")
    return near.groupBy("user_id").agg(F.sum("dist").alias("dist"))
