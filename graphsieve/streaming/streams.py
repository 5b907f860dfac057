"""Streams of events: windows, late rows, and search of finished windows as hosts.

All runs read a folder of Parquet with ``availableNow`` and write to Parquet, so they restart from their checkpoint.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from graphsieve.plans.lineage import shared_dir


def _place(spark: SparkSession) -> str:
    return f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"


def event_stream(spark: SparkSession, sf_dir: str, watermark: str = "1 hour", ends: str | None = None) -> DataFrame:
    """Events with an event time; the table is read as a stream of files.  ``ends``: a folder whose rows come with them."""
    path = f"{sf_dir.rstrip('/')}/events.parquet"
    schema = spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).parquet(path + "*")  # a file or a folder
    if ends:
        raw = raw.unionByName(spark.readStream.schema(schema).parquet(ends))  # before the watermark, so both move it
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def windows(events: DataFrame, kind: str = "tumbling", size: str = "7 days", slide: str = "1 day", gap: str = "6 hours") -> DataFrame:
    """``(user_id, start, end, events, types)`` by tumbling, sliding or session windows."""
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    got = events.groupBy("user_id", w.alias("w")).agg(F.count("*").alias("events"), F.size(F.collect_set("event_type")).cast("long").alias("types"))
    return got.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "events", "types")


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs the stream over what is there and returns what it wrote.  Append mode holds back windows that the watermark
    has not passed; ``complete`` returns all."""
    spark, at = stream.sparkSession, _place(stream.sparkSession)
    if mode == "complete":
        name = f"t{uuid.uuid4().hex}"
        stream.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", at + "/c").trigger(availableNow=True).start().awaitTermination()
        return spark.table(name)
    schema = stream.schema
    stream.writeStream.format("parquet").option("path", at + "/out").option("checkpointLocation", at + "/c").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(at + "/out")


def closed(spark: SparkSession, sf_dir: str, make, longest: str, watermark: str = "1 hour") -> DataFrame:
    """All windows of a finished table in append mode; ``make(events)`` has a column ``start``.  After the events a second run
    of the same checkpoint reads one marker row, so late that the watermark passes every window of an event; the
    marker's own windows are left out."""
    at, events = _place(spark), spark.read.parquet(f"{sf_dir.rstrip('/')}/events.parquet")
    ends, kind_of_ts = at + "/ends", events.schema["ts"].dataType
    spark.createDataFrame([], events.schema).write.parquet(ends)
    newest = events.agg(F.max(F.col("ts").cast("timestamp")).alias("newest"))

    def go() -> DataFrame:
        stream = make(event_stream(spark, sf_dir, watermark, ends))
        stream.writeStream.format("parquet").option("path", at + "/out").option("checkpointLocation", at + "/c").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(at + "/out")

    go()
    late = F.expr(f"newest + interval {longest} + interval {watermark} + interval 1 second").cast(kind_of_ts)
    newest.select(*((late if f.name == "ts" else F.lit(None).cast(f.dataType)).alias(f.name) for f in events.schema)).write.mode("append").parquet(ends)
    return go().join(F.broadcast(newest), F.col("start") <= F.col("newest")).drop("newest")


def closed_windows(spark: SparkSession, sf_dir: str, kind: str, size: str = "7 days", slide: str = "1 day", gap: str = "6 hours", watermark: str = "1 hour") -> DataFrame:
    return closed(spark, sf_dir, lambda events: windows(events, kind, size, slide, gap), gap if kind == "session" else size, watermark)


def late_rows(events: DataFrame, delay_seconds: int, arrival=None) -> DataFrame:
    """Batch replay: rows older than the newest one read before them, less the delay.  ``arrival``: a column of
    numbers by which rows arrive (ties by event id), else the event id."""
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    # one row per slice of arrival order first, so the global running maximum is over a few rows only
    sliced = events.withColumn("at", F.col("event_id") if arrival is None else arrival).withColumn("slice", F.floor(F.col("at") / 100_000)).withColumn("t", t)
    tops = sliced.groupBy("slice").agg(F.max("t").alias("top")).withColumn("before", F.max("top").over(W.orderBy("slice").rowsBetween(W.unboundedPreceding, -1)))
    own = F.max("t").over(W.partitionBy("slice").orderBy("at", "event_id").rowsBetween(W.unboundedPreceding, -1))
    return sliced.withColumn("own", own).join(F.broadcast(tops.select("slice", "before")), "slice").where(F.col("t") < F.greatest("own", "before") - delay_seconds * 1_000_000).select("event_id")


def search_stream(spark: SparkSession, sf_dir: str, index, days: int = 1, watermark: str = "1 hour", gap: str | None = None) -> DataFrame:
    """Answers of user-day graphs, or with ``gap`` of session graphs, which stay open in the state until no event has come for
    that long (their id is made of user and start).  A window's events are gathered in the stream's state and leave it once, whole, when the
    watermark has passed the window, so a day that is split over micro-batches is one graph; graphs are packed and
    searched in the row that holds their events."""
    import pyarrow as pa

    from graphsieve.functions.kernel import Host
    from graphsieve.plans.search import MAKERS

    method = MAKERS["two_phase"](index.local())

    def answers(batches):
        for batch in batches:
            query, found = [], []
            for g, events in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                got = sorted(method(session_host(events, Host))[0])
                query += [g] * len(got)
                found += got
            yield pa.RecordBatch.from_arrays([pa.array(query, pa.int64()), pa.array(found, pa.int64())], names=["query_id", "graph_id"])

    def days_of(events: DataFrame) -> DataFrame:
        window = F.session_window("ts", gap) if gap else F.window("ts", f"{days} days")
        whole = events.groupBy("user_id", window.alias("w")).agg(F.collect_list(F.struct("ts", "event_id", "event_type")).alias("events"))
        slot = F.floor(F.unix_timestamp("w.start") / (86400 * days)) if not gap else F.pmod(F.xxhash64("user_id", "w.start"), F.lit(100_000))
        return whole.select((F.col("user_id") * 100_000 + slot).cast("long").alias("query_id"), F.transform("events", lambda e: F.struct(F.unix_micros(e.ts).alias("t"), e.event_id.alias("i"), F.concat(F.lit("E:"), e.event_type).alias("label"))).alias("events"), F.col("w.start").alias("start"))

    return closed(spark, sf_dir, days_of, gap or f"{days} days", watermark).select("query_id", "events").mapInArrow(answers, "query_id long, graph_id long")


def session_host(events: list, host):
    """The session graph of some events: each is linked to the one before it and to the last one of its type."""
    events = sorted(events, key=lambda e: (e["t"], e["i"]))
    nbrs: list[dict] = [{} for _ in events]
    last: dict = {}
    for v, e in enumerate(events):
        for u in {v - 1, last.get(e["label"], -1)} - {-1}:
            nbrs[u][v] = nbrs[v][u] = 0
        last[e["label"]] = v
    return host([e["label"] for e in events], [sorted(n.items()) for n in nbrs])
