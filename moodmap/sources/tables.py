"""Messages, corpora carriers, regions and lexicons as DataFrames."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

LEXICON = T.StructType([T.StructField("word", T.StringType()), T.StructField("polarity", T.IntegerType())])
EVENT = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, text, lang, gold: the given labels as three classes."""
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "text", "lang"), table(spark, sf_dir, "labels")
    gold = F.when(F.col("toxic") == 1, -1).when(F.col("quality") == 1, 1).otherwise(0)
    return docs.join(labels, "doc_id", "left").select("doc_id", "text", "lang", gold.alias("gold"), "quality", "toxic")


def marked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, text, gold: texts with markers appended by label (synthetic; it exercises code only)."""
    base = labelled(spark, sf_dir)
    odd = F.col("doc_id") % 2 == 1
    suffix = (
        F.when(F.col("doc_id") % 10 == 9, "")
        .when(F.col("toxic") == 1, F.when(odd, " :(").otherwise(" :-("))
        .when(F.col("quality") == 1, F.when(odd, " :)").otherwise(" :-)"))
        .otherwise("")
    )
    extra = F.when(F.col("toxic").isNotNull() & (F.col("doc_id") % 17 == 0), " :)").otherwise("")
    return base.select("doc_id", F.concat("text", suffix, extra).alias("text"), "gold")


def short(spark: SparkSession, sf_dir: str) -> DataFrame:
    """msg_id, user_id, text: turns of conversations."""
    return table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("msg_id"), F.col("conv_id").alias("user_id"), "text")


def points(number: Column) -> dict[str, Column]:
    """lon and lat of a message, by its number and its user's c_nationkey."""

    def jitter(prime: int) -> Column:
        return ((number * prime) % 1401 - 700).cast("double") / 1000

    return {"lon": (F.col("c_nationkey") % 5).cast("double") + 0.5 + jitter(7919), "lat": F.floor(F.col("c_nationkey") / 5).cast("double") + 0.5 + jitter(104729)}


def located(spark: SparkSession, sf_dir: str) -> DataFrame:
    """msg_id, user_id, ts, doc_id, lon, lat, n_nationkey, located: events with a text by number and a point by the user's nation."""
    documents = table(spark, sf_dir, "documents").agg(F.count("*").alias("n_docs"))
    users = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey", "c_mktsegment")
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id").join(users, "user_id").crossJoin(F.broadcast(documents))
    at = points(F.col("event_id"))
    return e.select(
        F.col("event_id").alias("msg_id"), "user_id", "ts", (F.col("event_id") % F.col("n_docs")).alias("doc_id"), at["lon"].alias("lon"), at["lat"].alias("lat"),
        F.col("c_nationkey").alias("n_nationkey"), "c_mktsegment", (F.col("event_id") % 20 == 0).alias("located"),
    )


def grid_regions(spark: SparkSession, size: int = 5) -> DataFrame:
    """region_id, i, j, parent_id, ring, x0, x1, y0, y1: a tiling of size x size concave octagons over [0, 5) x [0, 5)."""
    step = 5.0 / size

    def corner(i, j):
        return step * i + step * ((37 * i + 61 * j) % 41 - 20) / 100, step * j + step * ((53 * i + 29 * j) % 41 - 20) / 100

    def across(i, j):  # middle of the edge from (i, j) to (i + 1, j)
        return step * (i + 0.5), step * j + step * ((17 * i + 43 * j) % 31 - 15) / 100

    def up(i, j):  # middle of the edge from (i, j) to (i, j + 1)
        return step * i + step * ((23 * i + 31 * j) % 31 - 15) / 100, step * (j + 0.5)

    rows = []
    for j in range(size):
        for i in range(size):
            ring = [corner(i, j), across(i, j), corner(i + 1, j), up(i + 1, j), corner(i + 1, j + 1), across(i, j + 1), corner(i, j + 1), up(i, j)]
            xs, ys = zip(*ring, strict=True)
            rows.append((i + size * j, i, j, (i + size * j) % 5 if size == 5 else None, ring, min(xs), max(xs), min(ys), max(ys)))
    return spark.createDataFrame(rows, "region_id int, i int, j int, parent_id int, ring array<struct<x:double,y:double>>, x0 double, x1 double, y0 double, y1 double")


def edges_sql(size: int) -> str:
    """The same regions' edges as SQL: region_id, i, j, x1, y1, x2, y2."""
    s = f"{5.0 / size!r}::DOUBLE"
    c = lambda i, j: (f"{s} * {i} + {s} * ((37 * {i} + 61 * {j}) % 41 - 20) / 100", f"{s} * {j} + {s} * ((53 * {i} + 29 * {j}) % 41 - 20) / 100")
    a = lambda i, j: (f"{s} * ({i} + 0.5::DOUBLE)", f"{s} * {j} + {s} * ((17 * {i} + 43 * {j}) % 31 - 15) / 100")
    u = lambda i, j: (f"{s} * {i} + {s} * ((23 * {i} + 31 * {j}) % 31 - 15) / 100", f"{s} * ({j} + 0.5::DOUBLE)")
    ring = [c("i", "j"), a("i", "j"), c("(i+1)", "j"), u("(i+1)", "j"), c("(i+1)", "(j+1)"), a("i", "(j+1)"), c("i", "(j+1)"), u("i", "j")]
    parts = [f"SELECT (i + {size} * j)::INT AS region_id, i::INT AS i, j::INT AS j, {p[0]} AS x1, {p[1]} AS y1, {q[0]} AS x2, {q[1]} AS y2 FROM g" for p, q in zip(ring, ring[1:] + ring[:1], strict=True)]
    return f"edges AS (WITH g AS (SELECT i, j FROM range(0, {size}) AS a(i), range(0, {size}) AS b(j)) " + " UNION ALL ".join(parts) + ")"


def load_lexicon(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """A lexicon from a csv (with header), json or parquet file, with a fixed schema."""
    reader = spark.read.schema(LEXICON)
    return reader.option("header", "true").csv(path) if kind == "csv" else getattr(reader, kind)(path)


def regions_from_json(shapes: DataFrame) -> DataFrame:
    """region_id and ring from shapes, JSON arrays of {x, y}."""
    return shapes.select("region_id", F.from_json("shape", "array<struct<x:double,y:double>>").alias("ring"))


def html_text(html: str = "html"):
    """The text of a page: without scripts, styles, tags and the commonest entities."""
    out = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"<[^>]*>", " ")
    for entity, sign in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(sign))
    return F.trim(F.regexp_replace(out, r"\s+", " "))
