"""What the training-data operators share: the shared folder, staged tables, workers' imports."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the contracts (space, tab, line feed, vertical tab, form feed, carriage return).
SPACE_RUN = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"

_shipped: set[str] = set()
_own: dict[str, str] = {}


def whole_text(name: str = "text") -> Column:
    """The text, with null as the empty text."""
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one where it is unset on a local master (tests)."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        app = spark.sparkContext.applicationId
        if app not in _own:
            _own[app] = tempfile.mkdtemp(prefix="moodmap-shared-")
        at = _own[app]
    return at.rstrip("/")


def staged(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it back.

    Cuts the lineage: a lost executor costs only its own tasks, and what follows
    does not compute the texts again. The table goes when the session's JVM ends.
    """
    spark = df.sparkSession
    at = f"{shared_folder(spark)}/moodmap-{label}-{uuid.uuid4().hex}"
    df.write.parquet(at)
    path = spark._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(path)
    return spark.read.schema(df.schema).parquet(at)


def ship(spark: SparkSession) -> None:
    """Give this package to the Python workers, once for each application."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    top = Path(__file__).resolve().parents[1]
    at = Path(tempfile.mkdtemp(prefix="moodmap-code-")) / f"{top.name}_code.zip"
    with zipfile.ZipFile(at, "w") as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, os.path.join(top.name, p.relative_to(top)))
    sc.addPyFile(str(at))
    _shipped.add(sc.applicationId)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_id(name: str = "text") -> Column:
    """Tells rows of one doc_id apart that have different texts."""
    return F.xxhash64(whole_text(name))


def numbered(df: DataFrame) -> DataFrame:
    """``df`` with its columns named kept_0, kept_1 and so on, so that no name of the input meets one made beside it."""
    return df.toDF(*(f"kept_{i}" for i in range(len(df.columns))))


def number_of(df: DataFrame, name: str) -> str:
    """The name that column ``name`` of ``df`` has in ``numbered(df)``."""
    names = df.columns if name in df.columns else [c.lower() for c in df.columns]
    return f"kept_{names.index(name)}"


def named(df: DataFrame, changed: dict[str, Column] | None = None) -> list[Column]:
    """The columns of ``numbered(df)`` under their own names again, with new values for some."""
    new = {number_of(df, c): value for c, value in (changed or {}).items()}
    return [new.get(f"kept_{i}", F.col(f"kept_{i}")).alias(c) for i, c in enumerate(df.columns)]


def free_name(df: DataFrame, name: str) -> str:
    """``name``, lengthened until no column of ``df`` has it (in any case)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def rows_kept(docs: DataFrame, kept: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose doc_id (nulls are equal) and text_id are in ``kept``, each once.

    The texts are shuffled once: both the join and the removal of repeated rows go by the same three columns."""
    key = ["no_id", "id", "text_id"]
    keyed = lambda df, doc: df.withColumns({"no_id": doc.isNull(), "id": F.coalesce(doc.cast("long"), F.lit(0).cast("long"))})
    rows = keyed(numbered(docs).withColumn("text_id", text_id(number_of(docs, "text"))), F.col(number_of(docs, "doc_id")))
    wanted = keyed(kept.select("doc_id", "text_id"), F.col("doc_id")).select(*key)
    return rows.join(wanted.hint("merge"), key, "left_semi").dropDuplicates(key).select(*named(docs))


def joined_by_size(rows: DataFrame, groups: DataFrame, key: str, share: int = 512) -> DataFrame:
    """``rows`` with the columns of their group in ``groups`` (one row for each ``key``, with its number of ``members``; both are read
    twice). Groups of more than 1/``share`` of all members, fewer than ``share``, are broadcast, so that no task gets one whole."""
    total = groups.agg(F.sum("members").alias("all_members"))
    large = F.broadcast(groups.crossJoin(F.broadcast(total)).where(F.col("members") * share > F.col("all_members")).drop("all_members"))
    others = rows.join(large.select(key), key, "left_anti").join(groups.hint("merge"), key)
    return rows.join(large, key).unionByName(others)
