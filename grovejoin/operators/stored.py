"""Tables that a query works out once and reads again."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def checkpoint_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir where it is set; else a temporary folder for a local master, and the warehouse, which a cluster shares."""
    if root := spark.conf.get("spark.checkpoint.dir", None):
        return root
    if spark.sparkContext.master.startswith("local"):
        return "file://" + tempfile.mkdtemp(prefix="grovejoin-")
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"


def kept(df: DataFrame, tag: str) -> DataFrame:
    """df as a table under checkpoint_root(): a join uses its trees many times, and each use of a lazy table would build them anew."""
    path = f"{checkpoint_root(df.sparkSession).rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
