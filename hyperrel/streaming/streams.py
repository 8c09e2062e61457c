"""Structured Streaming over arriving files, each query with a batch twin."""

from __future__ import annotations

import os
from collections.abc import Iterator

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hyperrel import aggregate, pipeline
from hyperrel.operators import oracle
from hyperrel.operators.workloads import documents, table
from hyperrel.shared import folder, saved

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def arriving(spark: SparkSession, d: str, parts: int = 3, keep: str = "true") -> DataFrame:
    """The events as a stream of files in order of time, one file a trigger."""
    path = folder(spark, "arrivals")
    ev = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).where(keep)
    # cut at quantiles of time, so that no task sorts all events
    cuts = ev.agg(F.percentile_approx(F.unix_micros("ts"), [k / parts for k in range(1, parts)]).alias("cuts")).first().cuts or []
    k = sum((F.when(F.unix_micros("ts") > c, 1).otherwise(0) for c in cuts), F.lit(1))
    ev = ev.withColumn("k", F.when(F.col("ts").isNull(), 1).otherwise(k))
    for k in range(1, parts + 1):
        ev.where(F.col("k") == k).drop("k").coalesce(1).write.mode("append").parquet(os.path.join(path, f"{k}"))
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there, and returns what it wrote: the executors write each batch to files, under its id
    (a repeated batch overwrites) or, in complete mode, in two places in turn, of which the last one counts."""
    spark, path, last = df.sparkSession, folder(df.sparkSession, "drained"), [0]

    def save(batch: DataFrame, no: int) -> None:
        last[0] = no
        batch.write.mode("overwrite").parquet(os.path.join(path, f"batch={no % 2 if mode == 'complete' else no}"))

    df.writeStream.outputMode(mode).foreachBatch(save).option("checkpointLocation", folder(spark, "stream")).trigger(availableNow=True).start().awaitTermination()
    try:
        got = spark.read.schema(df.schema).parquet(os.path.join(path, f"batch={last[0] % 2}") if mode == "complete" else path)
    except AnalysisException:  # no batch came
        return spark.createDataFrame([], df.schema)
    return got.select(*df.columns)


def st_tumbling(s, d):
    g = arriving(s, d).withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain(g, "complete").select(F.unix_seconds("w.start").alias("start"), "event_type", "n")


def st_sliding(s, d):
    g = arriving(s, d).groupBy(F.window("ts", "1 day", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drain(g, "complete").select(F.unix_seconds("w.start").alias("start"), "n")


def st_session(s, d):
    g = arriving(s, d).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain(g, "complete").groupBy("n").agg(F.count(F.lit(1)).alias("sessions"))


def st_watermark_late(s, d):
    """Windows that the watermark has closed: what append mode has written when the stream has seen all files."""
    g = arriving(s, d).withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drain(g, "append").select(F.unix_seconds("w.start").alias("start"), "n")


def st_dedup(s, d):
    g = arriving(s, d).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return drain(g).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def st_stream_static_join(s, d):
    users = table(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    return drain(arriving(s, d).join(users, "user_id").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n")), "complete")


def st_stream_stream_join(s, d):
    ev = arriving(s, d)
    a = ev.where("event_type = 'signup'").select(F.col("user_id").alias("u"), F.col("ts").alias("ta"), F.col("event_id").alias("a")).withWatermark("ta", "60 days")
    b = ev.where("event_type = 'click'").select("user_id", F.col("ts").alias("tb"), F.col("event_id").alias("b")).withWatermark("tb", "60 days")
    return drain(a.join(b, F.expr("u = user_id and tb > ta and tb <= ta + interval 1 hour"))).select("a", "b")


def _count(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
    state.update((n,))
    yield pd.DataFrame({"user_id": [key[0]], "event_type": [key[1]], "fr": [n]})


def st_running_fr(s, d):
    """A running count for each pair, held in arbitrary state; the last update of a pair is its count."""
    g = arriving(s, d).groupBy("user_id", "event_type").applyInPandasWithState(_count, "user_id long, event_type string, fr long", "fr long", "update", "NoTimeout")
    return drain(g, "update").groupBy("user_id", "event_type").agg(F.max("fr").alias("fr"))


def st_foreach_merge(s, d):
    """Each batch's links are written under its id (a repeated batch overwrites), then merged into relations."""
    path = folder(s, "links")

    def save(batch: DataFrame, no: int) -> None:
        link = batch.groupBy(F.col("user_id").alias("t"), F.col("event_type").alias("h"), F.pmod("event_id", F.lit(7)).cast("int").alias("pattern_no"), F.lit("all").alias("pld")).agg(F.count(F.lit(1)).alias("n"))
        link.write.mode("overwrite").parquet(os.path.join(path, f"batch={no}"))

    arriving(s, d).writeStream.foreachBatch(save).option("checkpointLocation", folder(s, "stream")).trigger(availableNow=True).start().awaitTermination()
    link = s.read.parquet(path).groupBy("t", "h", "pattern_no", "pld").agg(F.sum("n").alias("n"))
    return aggregate.roll_up(link, "t", "h").select("t", "h", "fr", "pid", "pld")


def w28_stream_arrival(s, d):
    """Extraction from documents as they arrive: each event brings one document, hits are counted by day and pattern. A batch
    counts its arrivals by document and day, and extracts the documents that no batch before it brought, each once."""
    docs = documents(s, d)
    places = saved(docs.select("doc_key").withColumn("place", F.row_number().over(Window.orderBy("doc_key")).cast("long") - 1), "places")
    came, hits, n = folder(s, "came"), folder(s, "hits"), max(docs.count(), 1)
    at = lambda path, no: os.path.join(path, f"batch={no}")

    def save(batch: DataFrame, no: int) -> None:
        day = F.unix_seconds(F.date_trunc("day", "ts")).alias("day")
        b = batch.groupBy((F.col("event_id") % n).alias("place"), day).agg(F.count(F.lit(1)).alias("n"))
        b.join(places, "place").groupBy("doc_key", "day").agg(F.sum("n").alias("n")).write.mode("overwrite").parquet(at(came, no))
        new = s.read.parquet(at(came, no)).select("doc_key").distinct()
        if no:
            new = new.join(s.read.parquet(*[at(came, k) for k in range(no)]), "doc_key", "left_anti")
        occ = pipeline.occurrences(docs.join(new, "doc_key", "left_semi"), pipeline.options(dedup="none"))
        occ.groupBy("doc_key", "pattern_id").agg(F.count(F.lit(1)).alias("hits")).write.mode("overwrite").parquet(at(hits, no))

    arriving(s, d).writeStream.foreachBatch(save).option("checkpointLocation", folder(s, "stream")).trigger(availableNow=True).start().awaitTermination()
    per = s.read.parquet(hits).select("doc_key", "pattern_id", "hits")
    return s.read.parquet(came).join(per, "doc_key").groupBy("day", "pattern_id").agg(F.sum(F.col("n") * F.col("hits")).alias("n"))


def queries() -> dict:
    return {f.__name__: f for f in (w28_stream_arrival, st_tumbling, st_sliding, st_session, st_watermark_late, st_dedup, st_stream_static_join, st_stream_stream_join, st_running_fr, st_foreach_merge)}


def oracle_sql() -> dict[str, str]:
    arrived = "with " + oracle.occurrences(sentence_dedup=False, domain_dedup=False) + ", per as (select doc_key, pattern_id, count(*) as n from occ group by 1, 2), place as (select doc_id as doc_key, row_number() over (order by doc_id) - 1 as place from documents)"
    return {
        "w28_stream_arrival": arrived + " select epoch(date_trunc('day', ts))::bigint as day, pattern_id, sum(n)::bigint as n from events join place on place = event_id % (select count(*) from documents) join per using (doc_key) group by 1, 2",
        "st_watermark_late": "select epoch(day)::bigint as start, n from (select date_trunc('day', ts) as day, count(*) as n from events group by 1) a where day + interval 1 day <= (select max(ts) from events) - interval 2 hour",
        "st_tumbling": "select epoch(date_trunc('day', ts))::bigint as start, event_type, count(*) as n from events group by 1, 2",
        "st_sliding": "select (epoch(ts)::bigint // 21600 - k) * 21600 as start, count(*) as n from (select date_trunc('second', ts) as ts from events) e, unnest([0, 1, 2, 3]) as u(k) group by 1",
        "st_session": "select n, count(*) as sessions from (select user_id, s, count(*) as n from (select user_id, sum(new) over (partition by user_id order by ts, event_id) as s from (select *, case when ts >= lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minutes then 1 else 0 end as new from events) a) b group by user_id, s) c group by n",
        "st_dedup": "select event_type, count(*) as n from (select distinct user_id, event_type from events) a group by event_type",
        "st_stream_static_join": "select c_nationkey, count(*) as n from events join customer on c_custkey = user_id group by 1",
        "st_stream_stream_join": "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour where a.event_type = 'signup' and b.event_type = 'click'",
        "st_running_fr": "select user_id, event_type, count(*) as fr from events group by 1, 2",
        "st_foreach_merge": "select user_id as t, event_type as h, count(*) as fr, count(distinct event_id % 7) as pid, 1 as pld from events group by 1, 2",
    }
