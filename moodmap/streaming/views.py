"""Live views: verdicts, windows, sessions and users' means over a stream of messages.

Texts are classified in the stream (``classified_live``), or, where many messages share
a text, verdicts are a static side joined to it; times are cast, for watermarks take no
timestamps without a zone.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.classify import Rules, classify_array
from ..operators.geo import assign_region
from ..sources import sinks
from ..sources import tables as src

DELAY = "1 hour"


def events(spark: SparkSession, sf: str) -> DataFrame:
    """msg_id, user_id, ts (with zone), doc_id as a stream."""
    n = src.table(spark, sf, "documents").agg(F.count("*").alias("n"))
    e = spark.readStream.schema(src.EVENT).parquet(f"{sf}/event[s].parquet")  # as a pattern the table may be one file too
    rows = e.select(F.col("event_id").alias("msg_id"), "user_id", F.col("ts").cast("timestamp").alias("ts"))
    return rows.join(F.broadcast(n)).select("msg_id", "user_id", "ts", (F.col("msg_id") % F.col("n")).alias("doc_id"))


def scored(spark: SparkSession, sf: str, verdicts: DataFrame) -> DataFrame:
    return events(spark, sf).join(verdicts.select("doc_id", "verdict"), "doc_id")


def classified_live(spark: SparkSession, sf: str, lexicon: DataFrame, rules: Rules) -> DataFrame:
    """msg_id, user_id, ts, doc_id and the verdict of each message's text, which is classified in the stream itself."""
    texts = src.table(spark, sf, "documents").select("doc_id", "text")
    return classify_array(events(spark, sf).join(texts, "doc_id"), lexicon, rules, "msg_id", ("user_id", "ts", "doc_id"))


def classified(spark: SparkSession, sf: str, lexicon: DataFrame, rules: Rules) -> DataFrame:
    return sinks.streamed(classified_live(spark, sf, lexicon, rules).select("msg_id", "verdict"), "live")


def regional(spark: SparkSession, sf: str, messages: DataFrame) -> DataFrame:
    """A stream of messages with the region of each user's point; users and regions are static sides."""
    users = src.table(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    placed = messages.join(users, "user_id").select("*", *(c.alias(n) for n, c in src.points(F.col("msg_id")).items()))
    return assign_region(placed, src.grid_regions(spark, 5))


def windowed(spark: SparkSession, sf: str, messages: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    """region_id, start, n, total of the closed windows of each region (-1: in none)."""
    s = regional(spark, sf, messages).withWatermark("ts", DELAY)
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    out = s.groupBy("region_id", w.alias("w")).agg(F.count("*").alias("n"), F.sum("verdict").alias("total"))
    return sinks.streamed(out.select("region_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n", "total"), "windows")


def sessions(spark: SparkSession, sf: str, verdicts: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, n, total of the closed sessions."""
    s = scored(spark, sf, verdicts).withWatermark("ts", DELAY)
    out = s.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"), F.sum("verdict").alias("total"))
    return sinks.streamed(out.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n", "total"), "sessions")


def deduplicated(spark: SparkSession, sf: str) -> DataFrame:
    """Each message once, from a stream in which every message comes twice."""
    e = events(spark, sf)
    return sinks.streamed(e.unionByName(e).withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["msg_id"]).select("msg_id"), "once")


def late(spark: SparkSession, sf: str, files: int = 8) -> DataFrame:
    """start, n, dropped of the closed windows, from a stream whose older half comes last: what the watermark dropped is what the
    windows lack, so no progress report is needed. A batch drops by the watermark that the batch before it closed windows with, so
    the newer half comes in two batches."""
    e = src.table(spark, sf, "events")
    middle = e.agg(F.expr("(min(event_id) + max(event_id)) div 2").alias("m"), F.max("event_id").alias("top")).select("m", F.expr("(m + top) div 2").alias("q"))
    at = sinks.folder(spark, "late")
    halves = e.crossJoin(F.broadcast(middle))
    for name, part in (("a", "event_id > m AND event_id <= q"), ("b", "event_id > q"), ("c", "event_id <= m")):
        halves.where(part).drop("m", "q").repartition(files).write.parquet(f"{at}/in/{name}")
    s = spark.readStream.schema(src.EVENT).option("maxFilesPerTrigger", files).option("recursiveFileLookup", "true").parquet(f"{at}/in")
    out = s.select(F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", DELAY).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    kept = sinks.streamed(out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n"), "late")
    whole = e.groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("start")).agg(F.count("*").alias("all"))
    return kept.join(whole, "start").select("start", "n", (F.col("all") - F.col("n")).alias("dropped"))


def user_mean(spark: SparkSession, sf: str, verdicts: DataFrame) -> DataFrame:
    """users, score: the mean of users' means. Each batch writes its users' sums in a folder of its own, which a repeated batch replaces;
    a reader adds them up, so no state is kept."""
    at = sinks.folder(spark, "users")

    def append(batch: DataFrame, number: int) -> None:
        batch.groupBy("user_id").agg(F.sum("verdict").alias("s"), F.count("*").alias("n")).write.mode("overwrite").parquet(f"{at}/sums/batch={number}")

    scored(spark, sf, verdicts).writeStream.foreachBatch(append).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    users = spark.read.schema("user_id long, s long, n long").parquet(f"{at}/sums").groupBy("user_id").agg(F.sum("s").alias("s"), F.sum("n").alias("n"))
    return users.agg(F.count("*").alias("users"), F.round(F.lit(100.0) * F.avg(F.col("s").cast("double") / F.col("n")), 6).alias("score"))


def copied(spark: SparkSession, sf: str) -> DataFrame:
    """event_id, user_id, event_type as a stream reads them, under a fixed schema."""
    rows = spark.readStream.schema(src.EVENT).parquet(f"{sf}/event[s].parquet").select("event_id", "user_id", "event_type")
    return sinks.streamed(rows, "copied")


def totals(spark: SparkSession, sf: str, messages: DataFrame) -> DataFrame:
    """region_id, n, total of all messages so far. Each batch leaves its regions' sums under its own number, so a batch that runs again
    replaces what it wrote."""
    at = sinks.folder(spark, "totals")

    def upsert(batch: DataFrame, number: int) -> None:
        batch.groupBy("region_id").agg(F.count("*").alias("n"), F.sum("verdict").alias("total")).write.mode("overwrite").parquet(f"{at}/sums/batch={number}")

    regional(spark, sf, messages).writeStream.foreachBatch(upsert).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    sums = spark.read.schema("region_id int, n long, total long").parquet(f"{at}/sums")
    return sums.groupBy("region_id").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))


def pip_pandas(points: DataFrame, regions: DataFrame) -> DataFrame:
    """The polygon test by a vectorised UDF, as a cross-check of the built-in one. Regions are few."""
    shapes = [(r["region_id"], [(p["x"], p["y"]) for p in r["ring"]]) for r in regions.select("region_id", "ring").limit(10_001).collect()]
    if len(shapes) > 10_000:
        raise ValueError("more than 10000 regions")

    @F.pandas_udf("int")
    def region(lon, lat):
        import numpy as np
        import pandas as pd

        x, y = lon.to_numpy(), lat.to_numpy()
        out = np.full(len(x), -1)
        for number, ring in shapes:
            odd = np.zeros(len(x), bool)
            for (x1, y1), (x2, y2) in zip(ring, ring[1:] + ring[:1]):
                if y1 != y2:
                    odd ^= ((y1 > y) != (y2 > y)) & (x < (x2 - x1) * ((y - y1) / (y2 - y1)) + x1)
            out[odd] = number
        return pd.Series(out)

    return points.withColumn("region_id", region("lon", "lat"))
