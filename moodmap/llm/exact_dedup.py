"""Exact dedup with a heavy-hitter split.

1. Every row gets the SHA-256 of its text after each white-space run became one
   space (native; staged, so texts are read once).
2. Each partition keeps a Misra-Gries summary of at most ``counters`` digests. A
   digest with f of all n rows keeps at least f - n/(counters+1) over all
   summaries, so those above n/heavy_share cannot be missed, and fewer than
   n / (n/heavy_share - n/(counters+1)) candidates can remain: a bound that does
   not grow with the data.
3. The candidates are counted exactly (map-side partial sums); those that are
   verified as frequent, fewer than ``heavy_share``, are broadcast and their rows
   are decided without a shuffle.
4. The other digests, of at most n/heavy_share rows each, are shuffled as usual:
   their sizes with partial sums, their rows past one row for each digest, so no
   task holds a group.

Null text counts as empty; null doc_ids come last in a group; of rows that are
equal in doc_id too, exactly one stays. An empty table gives no rows. Other
columns of the input do not matter.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE_RUN, rows_kept, ship, staged, text_id, whole_text


COLUMNS = ("doc_id", "digest", "text_id", "row_no", "group_size", "first")


def shrink(counts: dict[bytes, int], counters: int) -> dict[bytes, int]:
    """The Misra-Gries step for many at once: take the (counters+1)-th largest count from all."""
    if len(counts) <= counters:
        return counts
    cut = sorted(counts.values(), reverse=True)[counters]
    return {k: v - cut for k, v in counts.items() if v > cut}


def summaries(counters: int):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: dict[bytes, int] = {}
        for batch in batches:
            found = pc.value_counts(batch.column(0))
            for key, n in zip(found.field("values").to_pylist(), found.field("counts").to_pylist(), strict=True):
                kept[key] = kept.get(key, 0) + n
            kept = shrink(kept, counters)
        yield pa.RecordBatch.from_arrays([pa.array(list(kept), pa.binary()), pa.array(list(kept.values()), pa.int64())], ["digest", "low"])

    return run


def exact_dedup(docs: DataFrame, counters: int = 2047, heavy_share: int = 512) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256, text_id: one row for each row of ``docs``."""
    if counters <= heavy_share:
        raise ValueError("counters must be above heavy_share")
    ship(docs.sparkSession)
    digest = F.unhex(F.sha2(F.regexp_replace(whole_text(), SPACE_RUN, " "), 256))
    rows = staged(docs.select(F.col("doc_id").cast("long").alias("doc_id"), digest.alias("digest"), text_id().alias("text_id"), F.monotonically_increasing_id().alias("row_no")), "digests")
    order = F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id"), F.col("row_no"))

    total = F.broadcast(rows.agg(F.count("*").alias("n")))
    low = rows.select("digest").mapInArrow(summaries(counters), "digest binary, low long").groupBy("digest").agg(F.sum("low").alias("low"))
    maybe = low.crossJoin(total).where(F.col("low") >= F.col("n") / heavy_share - F.col("n") / (counters + 1)).select("digest")
    exact = rows.join(F.broadcast(maybe), "digest", "left_semi").groupBy("digest").agg(F.count("*").alias("group_size"), F.min(order).alias("first"))
    winners = staged(exact.crossJoin(total).where(F.col("group_size") * heavy_share > F.col("n")).drop("n"), "heavy")

    marked = rows.join(F.broadcast(winners), "digest", "left")
    heavy = marked.where(F.col("first").isNotNull())
    others = rows.join(F.broadcast(winners.select("digest")), "digest", "left_anti")
    sizes = others.groupBy("digest").agg(F.count("*").alias("group_size"), F.min(order).alias("first"))
    light = others.join(sizes.hint("merge"), "digest")
    both = heavy.select(*COLUMNS).unionByName(light.select(*COLUMNS))
    return both.select(
        "doc_id",
        F.col("first.doc_id").alias("keep_id"),
        "group_size",
        (F.col("row_no") == F.col("first.row_no")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
        "text_id",
    )


def deduplicated(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns."""
    return rows_kept(docs, exact_dedup(docs).where("kept"))


SQL = r"""
WITH d AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS h FROM documents)
SELECT doc_id, min(doc_id) OVER (PARTITION BY h) AS keep_id, count(*) OVER (PARTITION BY h) AS group_size,
       doc_id = min(doc_id) OVER (PARTITION BY h) AS kept, h AS text_sha256
FROM d
"""
