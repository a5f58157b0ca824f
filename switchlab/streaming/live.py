"""Live forms of the metrics on an arrival stream.

The stream is ``events``: each arrival carries a document's language as its tag.
Queries run with an available-now trigger over a folder of Parquet, so they end
and can be compared with their batch twins; state is bounded by watermarks.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from switchlab.session import shared_root
from switchlab.sources.posts import read

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def arrivals(spark: SparkSession, sf_dir: str, stream: bool = True) -> DataFrame:
    """event_id, ts, user_id, tag, text of each arrival, by a join to the documents table."""
    schema = read(spark, sf_dir, "events").schema
    ev = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir) if stream else read(spark, sf_dir, "events")
    docs = read(spark, sf_dir, "documents")
    n = docs.count()
    side = docs.select(F.col("doc_id").alias("d"), F.col("lang").alias("tag"), "text")
    ev = ev.withColumn("ts", F.col("ts").cast("timestamp"))
    return ev.join(side, F.col("event_id") % n == F.col("d")).select("event_id", "ts", "user_id", "tag", "text")


def run_now(out: DataFrame, mode: str = "append") -> DataFrame:
    """Drain a streaming frame and return what it wrote to the shared folder.

    ``append`` gives all rows, ``complete`` the last result, ``update`` every
    version of each row with its ``batch``. A batch that runs again after a
    failure writes over its own folder.
    """
    spark = out.sparkSession
    root = f"{shared_root(spark)}/stream-{uuid.uuid4().hex}"
    started = out.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/state").trigger(availableNow=True)
    if mode == "append":
        started.format("parquet").option("path", f"{root}/out").start().awaitTermination()
        return spark.read.schema(out.schema).parquet(f"{root}/out")
    last = [-1]

    def write(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{root}/out/batch={batch}")
        last[0] = batch

    started.foreachBatch(write).start().awaitTermination()
    if last[0] < 0:
        return spark.createDataFrame([], out.schema)
    return spark.read.parquet(f"{root}/out/batch={last[0]}") if mode == "complete" else spark.read.parquet(f"{root}/out")


def _m(counts: DataFrame) -> DataFrame:
    """window_start, tag, n rows to words and m_index a window."""
    n = F.col("n").cast("double")
    out = counts.groupBy("window_start").agg(F.count("*").alias("k"), F.sum("n").alias("words"), F.sum(n * n).alias("sq"))
    s = F.col("sq") / (F.col("words").cast("double") * F.col("words"))
    return out.select("window_start", "words", F.when(F.col("k") <= 1, 0.0).otherwise((1 - s) / ((F.col("k") - 1) * s)).alias("m_index"))


def windowed(arr: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return arr.groupBy(w.alias("w"), "tag").agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "tag", "n")


def m_index_windows(spark: SparkSession, sf_dir: str, length: str = "1 day", slide: str | None = None) -> DataFrame:
    live = windowed(arrivals(spark, sf_dir).withWatermark("ts", "1 hour"), length, slide)
    return _m(run_now(live, "complete"))


def sessions(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    arr = arrivals(spark, sf_dir).withWatermark("ts", "1 hour")
    live = arr.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("session_start"), "n")
    return run_now(live, "complete")


KEEP_DAYS = 90
STATE = "last_tag string, last_ts timestamp, n long, switches long"


def _user_rate(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:  # noqa: ANN001
    if state.hasTimedOut:  # silent for longer than KEEP_DAYS: the rate is written, the state goes
        state.remove()
        return
    last, at, n, sw = state.get if state.exists else (None, None, 0, 0)
    for pdf in frames:
        for ts, tag in sorted(zip(pdf["ts"], pdf["tag"], strict=True)):
            sw += int(last is not None and tag != last)
            last, at, n = tag, ts, n + 1
    state.update((last, at, n, sw))
    state.setTimeoutTimestamp(max(int(at.timestamp() * 1000), state.getCurrentWatermarkMs()) + KEEP_DAYS * 86_400_000)
    yield pd.DataFrame([(key[0], n, sw)], columns=["user_id", "n", "switches"])


def user_switch_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arrivals and tag changes of each user so far, by keyed state; the newest row of each user counts."""
    arr = arrivals(spark, sf_dir).withWatermark("ts", "1 hour").select("user_id", "ts", "tag")
    live = arr.groupBy("user_id").applyInPandasWithState(_user_rate, "user_id long, n long, switches long", STATE, "update", "EventTimeTimeout")
    return run_now(live, "update").groupBy("user_id").agg(F.max(F.struct("n", "switches")).alias("x")).select("user_id", "x.n", "x.switches")


def live_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arrivals without repeats of a user's text within the watermark; per user their number."""
    arr = arrivals(spark, sf_dir).withColumn("digest", F.md5("text")).withWatermark("ts", "60 days")
    return run_now(arr.dropDuplicatesWithinWatermark(["user_id", "digest"]).select("user_id", "digest")).groupBy("user_id").agg(F.count("*").alias("n"))


def live_labels(spark: SparkSession, sf_dir: str, lexicon_forms: DataFrame) -> DataFrame:
    """Arrivals labelled by a static lexicon as they come: first word of the text and whether each list has it."""
    arr = arrivals(spark, sf_dir).select("event_id", F.lower(F.regexp_extract("text", "^[\\p{L}]+", 0)).alias("first"))
    out = arr.join(lexicon_forms.select(F.col("form"), F.coalesce(F.col("general_en") > 0, F.lit(False)).alias("english")), F.col("first") == F.col("form"), "left")
    return run_now(out.select("event_id", "first", F.coalesce("english", F.lit(False)).alias("english")))


def late_rows(spark: SparkSession, events: DataFrame, delay: str = "1 hour", more: Iterable[Callable[[], None]] = ()) -> tuple[DataFrame, int]:
    """Daily counts of a stream of (ts) files and how many partial counts came behind the watermark.

    After each drain the next of ``more`` brings further files and the same query
    goes on from its checkpoint. Rows are late by the watermark of the batch before.
    """
    root = f"{shared_root(spark)}/stream-{uuid.uuid4().hex}"
    live = events.withWatermark("ts", delay).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("day"), "n")
    dropped = 0
    for bring in (lambda: None, *more):
        bring()
        q = live.writeStream.format("parquet").outputMode("append").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        dropped += sum(op.get("numRowsDroppedByWatermark", 0) for p in q.recentProgress for op in p["stateOperators"])
    return spark.read.schema(live.schema).parquet(f"{root}/out"), dropped


def late_data(spark: SparkSession, sf_dir: str, delay: str = "1 hour") -> DataFrame:
    """day, n, dropped: counts of closed days when one arrival of each day comes again after all others.

    Late arrivals of closed days change no count; ``dropped`` is their number.
    """
    root = f"{shared_root(spark)}/arrivals-{uuid.uuid4().hex}"
    ev = read(spark, sf_dir, "events").select(F.col("ts").cast("timestamp").alias("ts"), "event_id")
    bring = lambda rows: rows.select("ts").write.mode("append").parquet(root)
    bring(ev)
    again = ev.groupBy(F.to_date("ts").alias("d")).agg(F.min_by("ts", "event_id").alias("ts"))
    steps = [lambda: bring(ev.agg(F.max("ts").alias("ts"))), lambda: bring(again.coalesce(1))]
    days, dropped = late_rows(spark, spark.readStream.schema("ts timestamp").parquet(root), delay, steps)
    return days.withColumn("dropped", F.lit(dropped).cast("long"))


Query = Callable[[SparkSession, str], DataFrame]
