"""Sinks: scored messages, lexicons, maps and streams; all write to a folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own: dict[str, str] = {}


def folder(spark: SparkSession, label: str) -> str:
    """A new place in spark.checkpoint.dir, or in a temporary folder where that is unset on a local master (tests)."""
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        app = spark.sparkContext.applicationId
        if app not in _own:
            _own[app] = tempfile.mkdtemp(prefix="moodmap-shared-")
        top = _own[app]
    at = f"{top.rstrip('/')}/moodmap-{label}-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(path)
    return at


def stored(df: DataFrame, label: str) -> DataFrame:
    """``df`` written once and read back: what follows does not compute it again, and no lineage is kept."""
    at = folder(df.sparkSession, label)
    df.write.parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)


def write_scored(pred: DataFrame, at: str) -> None:
    """Partitioned by day, so later reads of a period skip the other days' files."""
    pred.withColumn("date", F.to_date("ts")).write.partitionBy("date").parquet(at)


def write_lexicon(lexicon: DataFrame, at: str, kind: str = "csv") -> None:
    """One file; a lexicon is small."""
    writer = lexicon.select("word", "polarity").orderBy("word").coalesce(1).write
    writer.option("header", "true").csv(at) if kind == "csv" else getattr(writer, kind)(at)


def write_map(scores: DataFrame, at: str) -> None:
    scores.select("region_id", "score").coalesce(1).write.option("header", "true").csv(at)


def streamed(df: DataFrame, label: str) -> DataFrame:
    """Run an append query over what is there, into Parquet, and read that."""
    spark = df.sparkSession
    at = folder(spark, label)
    df.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{at}/out")
