"""Shared plumbing: tables that survive lost executors, and range bucketing without sampling jobs."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as the word patterns of this subpackage see it.
ASCII_SPACE = " \t\n\x0b\x0c\r"

#: A key is hot from so many rows on, and so many keys at most are told to all tasks (about 16 bytes each).
HOT_ROWS, MOST_HOT = 2_000, 4_096

_own_root: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, else one of our own.

    Only a local master gets a temporary folder; any other session without the setting uses its
    warehouse, which the cluster shares by definition.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_stages"
    app = spark.sparkContext.applicationId
    if app not in _own_root:
        _own_root[app] = tempfile.mkdtemp(prefix="grovejoin-")
    return "file://" + _own_root[app]


def shared_path(spark: SparkSession, tag: str) -> str:
    """A new path below shared_root, removed when the driver's JVM ends."""
    path = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return path


def durable(df: DataFrame, tag: str) -> DataFrame:
    """Write df once to the shared folder and read it back: the lineage ends in files that no lost executor takes along."""
    path = shared_path(df.sparkSession, tag)
    df.write.parquet(path)
    made = df.sparkSession.read.schema(df.schema).parquet(path)
    made._written_to = path
    return made


def discard(df: DataFrame) -> None:
    """Remove the files of a table made by durable() that nothing reads any more."""
    jvm = df.sparkSession.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(df._written_to)
    at.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def hot_keys(counts: DataFrame, key: str, total: int) -> DataFrame:
    """hot_key, parts: the keys that hold more than HOT_ROWS rows and more than 1 / MOST_HOT of all, so MOST_HOT rows at most; a null key may be one.

    counts: key and rows, one row per key.
    """
    floor = max(HOT_ROWS, total // MOST_HOT)
    return counts.filter(F.col("rows") > floor).select(F.col(key).alias("hot_key"), F.least(F.lit(256), F.ceil(F.col("rows") / floor)).cast("int").alias("parts"))


def spread_join(many: DataFrame, few: DataFrame, key: str, hot: DataFrame, salt: Column) -> DataFrame:
    """Inner join on a column of both (null equals null), where many may hold a hot key any number of times and few holds it once or so.

    Rows of a hot key are dealt over `parts` tasks by salt, a hash of their own content; few's rows of such keys go to each.
    """
    listed = F.broadcast(hot)
    parts = F.coalesce("parts", F.lit(1))
    dealt = many.join(listed, many[key].eqNullSafe(listed["hot_key"]), "left").withColumn("_part", F.pmod(salt, parts).cast("int")).drop("hot_key", "parts")
    copied = few.join(listed, few[key].eqNullSafe(listed["hot_key"]), "left").withColumn("_to", F.explode(F.sequence(F.lit(0), parts - 1))).drop("hot_key", "parts")
    copied = copied.withColumnRenamed(key, "_key")
    return dealt.join(copied, dealt[key].eqNullSafe(copied["_key"]) & (dealt["_part"] == copied["_to"])).drop("_key", "_part", "_to")


def range_bucket(key: Column, cuts: list[int]) -> Column:
    """How many cuts lie at or below key, as a balanced tree of comparisons; null goes to 0."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(key < F.lit(cuts[mid]), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return F.when(key.isNull(), F.lit(0)).otherwise(tree(0, len(cuts)))


def row_count_at_most(df: DataFrame, bound: int) -> bool:
    """True if df has no more rows than bound; stops counting behind it."""
    return df.limit(bound + 1).count() <= bound
