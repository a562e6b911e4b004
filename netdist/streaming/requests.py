"""Route requests as a stream: answers, windows, repeats and late data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.functions import bound
from netdist.operators.search import RESULT, Space, astar

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def requests(spark: SparkSession, path: str, nodes: int, schema: str = EVENTS) -> DataFrame:
    """A stream of (event_id, ts, user_id, s, t) from Parquet files below path."""
    k = F.get_json_object("props", "$.k").cast("long")
    events = spark.readStream.schema(schema).parquet(path)
    return events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", (F.col("user_id") % nodes).alias("s"), ((7 * k + F.col("user_id")) % nodes).alias("t"))


def with_bound(stream: DataFrame, emb: DataFrame, mode: str = "symmetric") -> DataFrame:
    """Each request with the embedding's lower bound on its cost (stream-static joins)."""
    u = emb.select(F.col("node_id").alias("s"), F.col("fwd").alias("fs"))
    v = emb.select(F.col("node_id").alias("t"), F.col("fwd").alias("ft"))
    return stream.join(u, "s", "left").join(v, "t", "left").withColumn("bound", bound.sparse(F.col("fs"), F.col("ft"), mode)).drop("fs", "ft")


def answer(stream: DataFrame, space: Space, kind: str = "zero") -> DataFrame:
    """Each request's cost, path and accessed nodes (RESULT rows, event_id as qid)."""
    import pandas as pd

    shared = stream.sparkSession.sparkContext.broadcast(space)
    names = [x.split()[0] for x in RESULT.split(", ")]

    def part(frames):
        sp = shared.value
        for f in frames:
            rows = []
            for r in f.to_dict("records"):
                cost, path, n, e = astar(sp, sp.graph.at(r["s"]), sp.graph.at(r["t"]), kind)
                rows.append((r["event_id"], cost, [int(sp.graph.ids[x]) for x in path], "forward", 0, n, e, n))
            yield pd.DataFrame(rows, columns=names)

    return stream.select("event_id", "s", "t").mapInPandas(part, RESULT)


def windowed(stream: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Requests in each window; rows later than the watermark are dropped."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("requests")).select(F.col("w.start").alias("start"), "requests")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("requests")).select(F.col("w.start").alias("start"), "user_id", "requests")


def once(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """The first of equal requests within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["s", "t"])


def followed(stream: DataFrame, later: DataFrame, within: str = "1 hour") -> DataFrame:
    """Requests and later events of the same user within a time span (stream-stream join)."""
    a = stream.withWatermark("ts", "1 hour").alias("a")
    b = later.select(F.col("user_id").alias("user_2"), F.col("ts").alias("ts_2"), F.col("event_id").alias("event_2")).withWatermark("ts_2", "1 hour").alias("b")
    return a.join(b, F.expr(f"user_id = user_2 AND ts_2 > ts AND ts_2 <= ts + INTERVAL {within}"))
