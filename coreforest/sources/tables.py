"""The given tables with declared columns; drift raises instead of yielding nulls."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Columns that the engine reads, by table (fixed values).
COLUMNS = {
    "lineitem": {"l_orderkey": "bigint", "l_partkey": "bigint", "l_suppkey": "bigint"},
    "orders": {"o_orderkey": "bigint", "o_custkey": "bigint"},
    "customer": {"c_custkey": "bigint", "c_nationkey": "int", "c_acctbal": "double"},
    "supplier": {"s_suppkey": "bigint", "s_nationkey": "int"},
    "part": {"p_partkey": "bigint"},
    "nation": {"n_nationkey": "int", "n_regionkey": "int"},
    "region": {"r_regionkey": "int"},
    "events": {"event_id": "bigint", "ts": "timestamp_ntz", "user_id": "bigint", "event_type": "string"},
    "documents": {"doc_id": "bigint", "text": "string", "lang": "string", "source": "string", "n_chars": "bigint"},
    "embeddings": {"vec_id": "bigint", "embedding": "array<float>", "label": "int"},
    "pages": {"page_id": "bigint", "url": "string", "html": "string"},
    "conversations": {"conv_id": "bigint", "turn": "bigint"},
}


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by name; raises if a declared column is missing or of another type."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    have = dict(df.dtypes)
    drift = {c: (t, have.get(c)) for c, t in COLUMNS.get(name, {}).items() if have.get(c) != t}
    if drift:
        raise ValueError(f"{name}: declared and found types differ: {drift}")
    return df
