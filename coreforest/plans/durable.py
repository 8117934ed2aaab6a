"""Intermediate tables that survive the loss of executors."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession, name: str) -> str:
    """A fresh path under the cluster's checkpoint folder; a local folder only where none is set on one machine, as in tests."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = spark.sparkContext.getCheckpointDir()
        if not found:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='coreforest-')}")
            found = spark.sparkContext.getCheckpointDir()
        base = found
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str = "step", by: str | None = None) -> DataFrame:
    """`df` written once to the shared folder and read back: cuts lineage, and a lost executor costs no recomputation.

    `by` names a column with a folder for each of its values, so that a filter on it reads only those.
    """
    path = folder(df.sparkSession, name)
    (df.repartition(by).write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(df: DataFrame) -> None:
    """Deletes the files under a frame that `stored` returned and that nothing reads any more."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(name)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def bucketed(df: DataFrame, key: str, buckets: int | None = None) -> tuple[DataFrame, Callable[[], None]]:
    """`df` written once to the shared folder, bucketed and sorted by `key`, so joins on it do not shuffle it; and its removal."""
    spark = df.sparkSession
    path = folder(spark, "bucketed")
    name = "t_" + path.rsplit("-", 1)[1]
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    df.repartition(n, key).write.bucketBy(n, key).sortBy(key).option("path", path).saveAsTable(name)
    table = spark.table(name)

    def drop() -> None:
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        remove(spark.read.schema(df.schema).parquet(path))

    return table, drop
