"""Edge lists: text as public graph collections offer it, JSON lines, ORC or Parquet, and a Spark data source of its own."""

from __future__ import annotations

import glob
import os
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from coreforest.operators import graph


def read(spark: SparkSession, path: str, kind: str = "text", a: str = "u", b: str = "v", comment: str = "#") -> DataFrame:
    """Canonical edges.  text: two integers a line, by white space or commas; comment lines and malformed lines are left out."""
    if kind == "text":
        lines = spark.read.text(path).where(~F.ltrim("value").startswith(comment))
        parts = F.split(F.trim("value"), r"[\s,]+")
        pairs = lines.select(F.try_element_at(parts, F.lit(1)).alias(a), F.try_element_at(parts, F.lit(2)).alias(b))
        pairs = pairs.select(F.expr(f"try_cast({a} AS bigint)").alias(a), F.expr(f"try_cast({b} AS bigint)").alias(b))
    else:
        pairs = getattr(spark.read, kind)(path).select(a, b)
    return graph.normalise(pairs, a, b)


class _Span(InputPartition):
    def __init__(self, path: str, start: int, stop: int):
        self.path, self.start, self.stop = path, start, stop


class EdgeListSource(DataSource):
    """format("edgelist"): local or mounted text files, cut into byte ranges of option `span` (default 64 MB)."""

    @classmethod
    def name(cls) -> str:
        return "edgelist"

    def schema(self) -> str:
        return "u bigint, v bigint"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.span, self.comment = options["path"], int(options.get("span", 64 << 20)), options.get("comment", "#")

    def partitions(self) -> list[InputPartition]:
        paths = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
        return [_Span(p, at, min(at + self.span, size)) for p in paths if (size := os.path.getsize(p)) for at in range(0, size, self.span)]

    def read(self, partition: _Span) -> Iterator[tuple[int, int]]:
        with open(partition.path, "rb") as f:
            f.seek(max(0, partition.start - 1))
            if partition.start:
                f.readline()  # a line belongs to the range in which it starts
            while f.tell() < partition.stop and (line := f.readline()):
                text = line.decode("utf-8", "replace").strip()
                if text and not text.startswith(self.comment):
                    parts = text.replace(",", " ").split()
                    if len(parts) >= 2 and parts[0].lstrip("-").isdigit() and parts[1].lstrip("-").isdigit():
                        yield int(parts[0]), int(parts[1])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)


def write_bucketed(edges: DataFrame, table: str, buckets: int = 16) -> None:
    """Arcs as a table bucketed and sorted by source, so that joins on src need no shuffle."""
    graph.arcs(edges).write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(table)
