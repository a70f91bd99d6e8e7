"""Contiguous shards of near-equal bytes from a global prefix sum [native].

The documents are ordered by (key, size, checksum). Ranges of the key get their byte and row totals;
a running sum over these few totals gives each range its offset, and a window inside each range
finishes the prefix sum. A document goes to the shard in which its middle byte falls, so each shard's
size is off by at most about one document. Texts aren't moved: only (key, size, checksum) are shuffled. A key that
holds more than a range's rows gets ranges of its own, cut by size and checksum; so do null keys.

Defined results: null text counts as empty (size 1, checksum 0); a null key sorts first; equal rows are
interchangeable, so ties don't change what a shard holds; an empty table gives an empty result; other
columns of the input are ignored by shard_plan and kept by split_by_cuts.
"""

from __future__ import annotations

from collections import Counter

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import durable, range_bucket

#: Ranges of the key: at least RANGES, and more where a range would pass RANGE_ROWS rows, up to MOST_RANGES.
RANGES, RANGE_ROWS, MOST_RANGES = 256, 2_000_000, 4096


def sized(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, size (UTF-8 bytes and one more) and the text's CRC-32; the only pass over the texts."""
    body = F.coalesce(F.col(text), F.lit(""))
    return docs.select(
        F.col(key).cast("long").alias("doc_id"),
        (F.octet_length(body) + F.lit(1)).cast("long").alias("size"),
        F.crc32(body.cast("binary")).cast("long").alias("text_crc32"),
    )


def ordered_ranges(slim: DataFrame, ranges: int) -> Column:
    """A number for each row of a table made by sized(), rising with (doc_id, size, text_crc32): rows of a range share it, and no range holds much more than its part but of rows that are equal."""
    wanted = [k / ranges for k in range(1, ranges)]
    total, nulls, got = slim.agg(F.count(F.lit(1)), F.count_if(F.col("doc_id").isNull()), F.percentile_approx("doc_id", wanted or [0.5], max(10_000, 20 * ranges))).first()
    got = got or []
    hot: dict[int | None, int] = {v: n for v, n in Counter(got).items() if n > 1}
    cuts = sorted(set(got) | {v + 1 for v in hot})
    if nulls and total and nulls * ranges // total > 1:
        hot[None] = nulls * ranges // total
    sub = F.lit(0)
    if hot:  # a key is listed for each of its ranges, so `ranges` entries at most
        spot = F.col("size") * (1 << 32) + F.col("text_crc32")
        keys = [v for v in hot if v is not None]
        mine = F.col("doc_id").isin(keys) | (F.col("doc_id").isNull() if None in hot else F.lit(False))
        parts = max(hot.values()) + 1
        found = slim.filter(mine).groupBy("doc_id").agg(F.percentile_approx(spot, [k / parts for k in range(1, parts)], max(10_000, 20 * parts)).alias("cuts")).collect()
        for r in found:
            sub = F.when(F.col("doc_id").eqNullSafe(F.lit(r["doc_id"]).cast("long")), range_bucket(spot, sorted(set(r["cuts"])))).otherwise(sub)
    return F.when(F.col("doc_id").isNull(), F.lit(0)).otherwise(range_bucket(F.col("doc_id"), cuts) + 1).cast("long") * (1 << 20) + sub


def shard_plan(slim: DataFrame, n_shards: int = 8, ranges: int | None = None) -> DataFrame:
    """doc_id, size, text_crc32, shard, slot for a table made by sized(); slim should be a written table, as it is read several times."""
    if n_shards < 1:
        raise ValueError("n_shards must be 1 or more")
    ranges = ranges or max(RANGES, min(MOST_RANGES, slim.count() // RANGE_ROWS))
    placed = slim.withColumn("bucket", ordered_ranges(slim, ranges))
    totals = placed.groupBy("bucket").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("rows"))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = totals.select(  # `ranges` rows at most
        "bucket",
        F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("bytes_before"),
        F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("rows_before"),
        F.sum("bytes").over(everything).alias("all_bytes"),
    )
    inside = Window.partitionBy("bucket").orderBy(F.col("doc_id").asc_nulls_first(), "size", "text_crc32")
    running = placed.select(
        "*",
        F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)).alias("bytes_here"),
        F.row_number().over(inside).alias("row_here"),
    )
    twice_middle = 2 * (F.col("bytes_before") + F.col("bytes_here")) - F.col("size")
    cut = (running.join(F.broadcast(offsets), "bucket")).select(
        "doc_id", "size", "text_crc32",
        F.least(F.lit(n_shards - 1), F.floor(twice_middle * n_shards / (2 * F.col("all_bytes")))).cast("int").alias("shard"),
        (F.col("rows_before") + F.col("row_here") - 1).alias("row"),
    )
    starts = cut.groupBy("shard").agg(F.min("row").alias("first_row"))  # n_shards rows at most
    return cut.join(F.broadcast(starts), "shard").select(
        "doc_id", "size", "text_crc32", "shard", (F.col("row") - F.col("first_row")).cast("long").alias("slot")
    )


def shard_documents(docs: DataFrame, n_shards: int = 8, key: str = "doc_id", text: str = "text", ranges: int | None = None) -> DataFrame:
    """The plan over the whole of docs."""
    return shard_plan(durable(sized(docs, key, text), "sizes"), n_shards, ranges)


def split_by_cuts(docs: DataFrame, plan: DataFrame, key: str = "doc_id") -> DataFrame:
    """docs with a shard column. As shards are contiguous, the plan's n_shards first keys decide; nothing is joined or shuffled.

    Where equal keys straddle a cut, they all go to the later shard.
    """
    firsts = plan.groupBy("shard").agg(F.min("doc_id").alias("first")).orderBy("shard").collect()  # n_shards rows
    cuts = [r["first"] for r in firsts[1:] if r["first"] is not None]
    found = range_bucket(F.col(key), sorted(cuts))
    return docs.withColumn("shard", found.cast("int"))
