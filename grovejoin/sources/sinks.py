"""Where trees, indexes and pairs go: partitioned and bucketed tables, JSON lines, and the folder that a stream appends to."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_trees_by_size(trees: DataFrame, path: str, tau: int) -> None:
    """Parquet partitioned by size cell (n div (tau + 1)) and sorted by n inside: a size window reads two cells of the folder at most."""
    cells = trees.withColumn("size_cell", F.floor(F.col("n") / (tau + 1)).cast("int"))
    cells.repartition("size_cell", F.pmod(F.xxhash64("tree_id"), F.lit(16))).sortWithinPartitions("size_cell", "n", "tree_id").write.mode("overwrite").partitionBy("size_cell").parquet(path)


def read_size_window(spark, path: str, n: int, tau: int) -> DataFrame:
    """The stored trees whose size is within tau of n; the cells are pruned by the folder's names."""
    cell = F.col("size_cell").between((max(1, n - tau)) // (tau + 1), (n + tau) // (tau + 1))
    return spark.read.parquet(path).filter(cell & F.col("n").between(n - tau, n + tau)).drop("size_cell")


def write_index(pieces: DataFrame, table: str, buckets: int = 64) -> None:
    """Pieces as a table bucketed by twig: joins on the twig need no shuffle of it any more."""
    pieces.write.mode("overwrite").bucketBy(buckets, "twig").sortBy("twig").format("parquet").saveAsTable(table)


def write_pairs_json(pairs: DataFrame, path: str) -> None:
    """One JSON object per pair and line."""
    pairs.select(F.to_json(F.struct("left_id", "right_id", "dist")).alias("value")).write.mode("overwrite").text(path)


def read_pairs_json(spark, path: str) -> DataFrame:
    return spark.read.schema("left_id long, right_id long, dist int").json(path)


def stream_trees(stream: DataFrame, path: str, checkpoint: str):
    """Append a stream's trees to a Parquet folder, exactly once, until what is there now is read."""
    return stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
