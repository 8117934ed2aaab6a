"""Reproducible shuffle into shards: a Feistel permutation with cycle walking over global row numbers.

Everything is DataFrame expressions; no Python runs on executors.

* Row numbers.  A row belongs to one of `BUCKETS` buckets by doc_id, checksum and size; its number is the bucket's offset
  (a window over at most `BUCKETS` counts) plus its rank within the bucket.  No row set is ever sorted as a whole, and the
  numbers depend on the rows alone, not on files, partitions or retries.  Only (doc_id, size, checksum) is shuffled.
* Permutation.  With N rows, numbers are written as (l, r) in Z_a x Z_b with a = ceil(sqrt N), b = ceil(N / a), and passed
  through additive Feistel rounds; a value of N or more is walked on until it falls below N.  At most a*b - N < a values
  lie outside, so `WALK` steps are exact for N up to WALK^2 and otherwise miss with a chance below WALK^-WALK; a value
  still outside raises an error instead of being lost.
* Law `rows`: shard = p mod n, slot = p div n: counts at most one apart, slots gapless by construction.

Nulls: a null text has size 8 and checksum 0; a null doc_id is a value of its own.  Repeated rows each get their own
place; which of two identical rows gets which is immaterial.  An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

BUCKETS = 4096
WALK = 64
#: Modulus and multipliers of the round function and the bucket law (fixed values).
PRIME = 2147483647
MULTIPLIERS = (48271, 69621, 39373, 16807)


def _bucket(doc_id: str, crc: str, size: str) -> str:
    return f"((coalesce(abs({doc_id} % {PRIME}), 0) * 48271 + {crc} % {PRIME} + {size} % {PRIME}) % {PRIME} * 69621 % {PRIME}) % {BUCKETS}"


def _amount(half: str, k: int, seed: int) -> str:
    """What round k adds to one half, from the other half; plain 64-bit arithmetic that cannot overflow."""
    key = (seed * 7919 + k * 104729 + 12345) % PRIME
    return f"((({half} % {PRIME}) * {MULTIPLIERS[k]} + {key}) % {PRIME} * 40692 % {PRIME})"


def _step(x: str, seed: int) -> str:
    """SQL (Spark) of one pass of the permutation on the number `x`, with a and b in scope."""
    out = f"named_struct('l', {x} div b, 'r', {x} % b)"
    for k in range(4):
        l, r = f"element_at(t{k}, 1)", f"element_at(t{k}, 2)"
        changed = f"array(({l} + {_amount(r, k, seed)}) % a, {r})" if k % 2 == 0 else f"array({l}, ({r} + {_amount(l, k, seed)}) % b)"
        out = f"array({x} div b, {x} % b)" if k == 0 else out
        out = f"element_at(transform(array({out}), t{k} -> {changed}), 1)"
    return f"element_at(transform(array({out}), z -> element_at(z, 1) * b + element_at(z, 2)), 1)"


def numbered(rows: DataFrame, *order: str) -> DataFrame:
    """`rows` (with a column bucket) plus number (0-based, global) and total, without a global sort."""
    counts = rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
    up_to = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = counts.select("bucket", F.coalesce(F.sum("n").over(up_to), F.lit(0)).alias("before"), F.sum("n").over(whole).alias("total"))
    rank = F.row_number().over(Window.partitionBy("bucket").orderBy(*order)) - 1
    ranked = rows.withColumn("rank", rank.cast("long"))
    return ranked.join(F.broadcast(offsets), "bucket").withColumn("number", F.col("rank") + F.col("before")).drop("rank", "before")


def assign(docs: DataFrame, shards: int = 24, seed: int = 17, walk: int = WALK) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard (null under this law), and the row's place in the shuffle.

    The offsets table that is broadcast has at most `BUCKETS` rows whatever the input.
    """
    size = F.coalesce(F.octet_length("text"), F.lit(0)).cast("long") + 8
    crc = F.coalesce(F.crc32(F.encode("text", "UTF-8")), F.lit(0)).cast("long")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), size.alias("size"), crc.alias("text_crc32"))
    rows = rows.withColumn("bucket", F.expr(_bucket("doc_id", "text_crc32", "size")))
    placed = numbered(rows, "doc_id", "text_crc32", "size")
    placed = placed.withColumn("a", F.ceil(F.sqrt(F.col("total").cast("double")))).withColumn("b", F.expr("(total + a - 1) div a"))
    walked = f"aggregate(sequence(1, {int(walk)}), number, (x, i) -> if(i > 1 and x < total, x, {_step('x', seed)}))"
    placed = placed.withColumn("place", F.expr(walked))
    placed = placed.withColumn("place", F.expr("if(place < total, place, cast(raise_error('the walk left a row outside; raise walk') as bigint))"))
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), (F.col("place") % shards).cast("int").alias("shard"), F.expr(f"place div {int(shards)}").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, assigned: DataFrame, path: str) -> None:
    """Writes the documents by shard, each shard's rows in slot order.  A doc_id must name one row here."""
    placed = docs.join(assigned.select("doc_id", "shard", "slot"), "doc_id")
    placed.repartition("shard").sortWithinPartitions("shard", "slot").write.mode("overwrite").partitionBy("shard").parquet(path)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return assign(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


def _oracle(seed: int = 17, shards: int = 24) -> str:
    """DuckDB: the checksum byte by byte, then the same numbers, rounds and walk."""

    def rounds(x: str) -> str:
        inner = f"SELECT doc_id, size, text_crc32, total, a, b, steps, {x} // b AS l, {x} % b AS r FROM walk WHERE steps = 0 OR {x} >= total"
        for k in range(4):
            l, r = (f"(l + {_amount('r', k, seed)}) % a", "r") if k % 2 == 0 else ("l", f"(r + {_amount('l', k, seed)}) % b")
            inner = f"SELECT doc_id, size, text_crc32, total, a, b, steps, {l} AS l, {r} AS r FROM ({inner})"
        return inner

    step = "xor(c >> 8, tab[(xor(c, o) & 255) + 1])"
    return f"""
WITH RECURSIVE bits AS (SELECT i::BIGINT AS i, 0 AS k, i::BIGINT AS c FROM range(256) q(i)
    UNION ALL SELECT i, k + 1, CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END FROM bits WHERE k < 8),
tabs AS (SELECT list(c ORDER BY i) AS tab FROM bits WHERE k = 8),
bytes AS (SELECT doc_id, text, [('0x' || substr(h, 2 * j::INT + 1, 2))::BIGINT FOR j IN range(length(h) // 2)] AS bs
    FROM (SELECT doc_id, text, hex(encode(text)) AS h FROM documents)),
sums AS (SELECT doc_id, octet_length(encode(coalesce(text, '')))::BIGINT + 8 AS size,
    CASE WHEN coalesce(text, '') = '' THEN 0 ELSE xor(list_reduce(list_prepend(4294967295::BIGINT, bs), lambda c, o: {step}), 4294967295) END AS text_crc32
    FROM bytes, tabs),
buckets AS (SELECT *, {_bucket("doc_id", "text_crc32", "size")} AS bucket FROM sums),
nums AS (SELECT doc_id, size, text_crc32, row_number() OVER (ORDER BY bucket, doc_id NULLS FIRST, text_crc32, size) - 1 AS number, count(*) OVER () AS total FROM buckets),
sides AS (SELECT *, ceil(sqrt(total))::BIGINT AS a, (total + ceil(sqrt(total))::BIGINT - 1) // ceil(sqrt(total))::BIGINT AS b FROM nums),
walk AS (SELECT doc_id, size, text_crc32, total, a, b, 0 AS steps, number AS x FROM sides
    UNION ALL SELECT doc_id, size, text_crc32, total, a, b, steps + 1, l * b + r FROM ({rounds("x")}))
SELECT doc_id, size, text_crc32, 'rows' AS law, (x % {shards})::INT AS shard, (x // {shards})::BIGINT AS slot, NULL::INT AS grown_shard
FROM walk WHERE steps > 0 AND x < total"""


ORACLE = _oracle()
