"""Point in polygon, and scores of regions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _inside_sql(lon: str, lat: str, ring: str) -> str:
    crossings = (
        f"size(filter(sequence(0, size({ring}) - 1), i -> ({ring}[i].y > {lat}) <> ({ring}[(i + 1) % size({ring})].y > {lat})"
        f" AND {lon} < ({ring}[(i + 1) % size({ring})].x - {ring}[i].x) * try_divide({lat} - {ring}[i].y, {ring}[(i + 1) % size({ring})].y - {ring}[i].y) + {ring}[i].x))"
    )
    return f"{crossings} % 2 = 1"


def inside(lon: str = "lon", lat: str = "lat", ring: str = "ring") -> Column:
    """Ray crossing with half-open edges: each point of a tiling is in at most one region."""
    return F.expr(_inside_sql(lon, lat, ring))


def inside_rings(lon: str = "lon", lat: str = "lat", rings: str = "rings") -> Column:
    """Several rings (islands, holes): inside an odd number of them."""
    one = (
        f"size(filter(sequence(0, size(g) - 1), i -> (g[i].y > {lat}) <> (g[(i + 1) % size(g)].y > {lat})"
        f" AND {lon} < (g[(i + 1) % size(g)].x - g[i].x) * try_divide({lat} - g[i].y, g[(i + 1) % size(g)].y - g[i].y) + g[i].x))"
    )
    return F.expr(f"aggregate({rings}, 0, (s, g) -> s + {one}) % 2 = 1")


def assign_region(points: DataFrame, regions: DataFrame, max_regions: int = 10_000) -> DataFrame:
    """points with region_id (-1: in none). Boxes first, then the exact test; for few regions, whose number is checked before they are
    broadcast. More of them need ``assign_region_cells``."""
    if regions.limit(max_regions + 1).count() > max_regions:
        raise ValueError(f"more than {max_regions} regions: use assign_region_cells")
    shapes = F.broadcast(regions.select("region_id", "ring", "x0", "x1", "y0", "y1"))
    box = F.col("lon").between(F.col("x0"), F.col("x1")) & F.col("lat").between(F.col("y0"), F.col("y1"))
    return points.join(shapes, box & inside(), "left").withColumn("region_id", F.coalesce("region_id", F.lit(-1))).drop("ring", "x0", "x1", "y0", "y1")


def cells(regions: DataFrame, size: float) -> DataFrame:
    """region_id, ring, cx, cy: a row for each grid cell that a region's box touches."""
    span = lambda lo, hi: F.sequence(F.floor(F.col(lo) / size), F.floor(F.col(hi) / size))
    return regions.select("region_id", "ring", F.explode(span("x0", "x1")).alias("cx"), span("y0", "y1").alias("ys")).select("region_id", "ring", "cx", F.explode("ys").alias("cy"))


def assign_region_cells(points: DataFrame, regions: DataFrame, size: float = 0.25) -> DataFrame:
    """The same by one equality join on grid cells, for many regions: a cell holds the regions that touch it (few, whatever the
    number of points), and the exact test picks among them; no nested loop, no join back, and points are read once. Which side is
    broadcast is Spark's choice by size."""
    touching = cells(regions, size).groupBy("cx", "cy").agg(F.collect_list(F.struct("region_id", "ring")).alias("near"))
    placed = points.withColumns({"cx": F.floor(F.col("lon") / size), "cy": F.floor(F.col("lat") / size)}).join(touching, ["cx", "cy"], "left")
    found = F.expr(f"get(filter(near, r -> {_inside_sql('lon', 'lat', 'r.ring')}), 0).region_id")
    return placed.withColumn("region_id", F.coalesce(found, F.lit(-1))).drop("cx", "cy", "near")


def region_score(df: DataFrame, weight: str = "message", scale: float = 100.0, by: tuple[str, ...] = ("region_id",)) -> DataFrame:
    """by, n_messages, n_users, score: the mean verdict of messages, or of users' means, times ``scale``.

    The first shuffle is on region and user, so a region with a large share of all rows is split by its users."""
    users = df.groupBy(*by, "user_id").agg(F.sum("verdict").alias("s"), F.count("*").alias("n"))
    if weight == "user":
        mean = F.avg(F.col("s").cast("double") / F.col("n"))
    else:
        mean = F.sum("s").cast("double") / F.sum("n")
    return users.groupBy(*by).agg(F.sum("n").alias("n_messages"), F.count("*").alias("n_users"), (F.lit(scale) * mean).alias("score"))


def parent_contrast(scores: DataFrame) -> DataFrame:
    """parent_id, regions, least, most, mean; and overlap: whether its range meets that of every other parent."""
    p = scores.groupBy("parent_id").agg(F.count("*").alias("regions"), F.min("score").alias("least"), F.max("score").alias("most"), F.avg("score").alias("mean"))
    bounds = p.agg(F.min("most").alias("lowest_top"), F.max("least").alias("highest_bottom"))
    return p.crossJoin(F.broadcast(bounds)).select("parent_id", "regions", "least", "most", "mean", ((F.col("least") <= F.col("lowest_top")) & (F.col("most") >= F.col("highest_bottom"))).alias("overlap"))


def largest_vs_mean(scores: DataFrame, k: int = 10) -> DataFrame:
    """The k regions with most users, against the mean over regions."""
    mean = scores.agg(F.avg("score").alias("avg_of_regions"))
    top = scores.orderBy(F.desc("n_users"), "region_id").limit(k).crossJoin(F.broadcast(mean))
    place = F.when(F.round("score") > F.round("avg_of_regions"), "above").when(F.round("score") < F.round("avg_of_regions"), "below").otherwise("at")
    return top.select("region_id", "n_users", "score", "avg_of_regions", place.alias("place"))


def grid_neighbours(regions: DataFrame) -> DataFrame:
    """a, b: regions of the test grid that share an edge; both directions."""
    g = regions.select("region_id", "i", "j")
    steps = F.explode(F.array(*(F.struct(F.lit(x).alias("di"), F.lit(y).alias("dj")) for x, y in ((1, 0), (-1, 0), (0, 1), (0, -1)))))
    near = g.select(F.col("region_id").alias("a"), "i", "j", steps.alias("s")).select("a", (F.col("i") + F.col("s.di")).alias("i"), (F.col("j") + F.col("s.dj")).alias("j"))
    return near.join(g.withColumnRenamed("region_id", "b"), ["i", "j"]).select("a", "b")


def neighbour_contrast(scores: DataFrame, adjacent: DataFrame) -> DataFrame:
    """region_id, score, around (mean of adjacent regions), contrast."""
    s = scores.select("region_id", "score")
    around = adjacent.join(s.select(F.col("region_id").alias("b"), F.col("score").alias("other")), "b").groupBy(F.col("a").alias("region_id")).agg(F.avg("other").alias("around"), F.count("*").alias("degree"))
    return s.join(around, "region_id").withColumn("contrast", F.col("score") - F.col("around"))


def extremes(scores: DataFrame, k: int = 3) -> DataFrame:
    """The k most positive and negative regions, by two heaps."""
    high = scores.orderBy(F.desc("score"), "region_id").limit(k).withColumn("side", F.lit("high"))
    low = scores.orderBy("score", "region_id").limit(k).withColumn("side", F.lit("low"))
    return high.unionByName(low).select("side", "region_id", "score")


def coverage(df: DataFrame, by: str = "region_id") -> DataFrame:
    """by, n, covered, share, score, covered_score: how many messages have a hit, and the score among those."""
    hit = F.col("n_pos") + F.col("n_neg") > 0
    sums = df.groupBy(by).agg(F.count("*").alias("n"), F.count_if(hit).alias("covered"), F.sum("verdict").alias("s"), F.sum(F.when(hit, F.col("verdict")).otherwise(0)).alias("sc"))
    d = lambda c: F.col(c).cast("double")
    return sums.select(by, "n", "covered", (d("covered") / d("n")).alias("share"), (100.0 * d("s") / d("n")).alias("score"), (100.0 * F.try_divide(d("sc"), d("covered"))).alias("covered_score"))


def moving_mood(daily: DataFrame, days: int = 7) -> DataFrame:
    """region_id, day, moving: mean of the daily scores of the last ``days`` days."""
    w = Window.partitionBy("region_id").orderBy(F.datediff("day", F.lit("1970-01-01"))).rangeBetween(-(days - 1), 0)
    return daily.select("region_id", "day", "score", F.avg("score").over(w).alias("moving"))
