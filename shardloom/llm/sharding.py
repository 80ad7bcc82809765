"""Contiguous shards of nearly equal bytes, from global prefix sums.

The rows are put in the order of their id.  Each range partition sums its sizes, the few
per-partition totals are summed up on the driver, and a row's place in the corpus is its
partition's total plus a running sum inside the partition.  A row goes to the shard in whose
equal share of the bytes its middle byte lies, so shards are contiguous in the id and differ
from the target by less than the rows at their two cuts.

Only ids, sizes and checksums are moved; texts never are.

Edge cases: a null text counts as empty; null ids come first; repeated ids are ordered by
checksum and size, equal rows get different slots; an empty table gives no rows; extra
columns are ignored by `plan` and kept by `assign`, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

OVERHEAD = 16


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", overhead: int = OVERHEAD) -> DataFrame:
    """id, size in bytes with overhead, and CRC-32 of the UTF-8 bytes."""
    raw = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    return docs.select(F.col(id_col), (F.octet_length(raw).cast("long") + F.lit(overhead)).alias("size"), F.crc32(raw).alias("text_crc32"))


def plan(sized: DataFrame, shards: int, id_col: str = "doc_id") -> DataFrame:
    """Adds shard and slot to rows (id, size, text_crc32).  The driver gets one row for each partition and shard."""
    spark = sized.sparkSession
    order = [F.col(id_col).asc_nulls_first(), "text_crc32", "size"]
    dealt = cut(sized.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    totals = dealt.groupBy("_part").agg(F.sum("size").alias("n")).orderBy("_part").collect()
    base, total = [], 0
    for row in totals:
        base.append((row["_part"], total))
        total += row["n"]
    if not base:
        return sized.withColumn("shard", F.lit(0)).withColumn("slot", F.lit(0).cast("long")).limit(0)
    within = Window.partitionBy("_part").orderBy(*order)
    bases = spark.createDataFrame(base, "_part int, _base long")
    # twice the middle byte, against twice the total
    middle = 2 * F.col("_base") + 2 * F.sum("size").over(within.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    placed = dealt.join(F.broadcast(bases), "_part").withColumn("shard", F.least(F.lit(shards - 1), F.floor(middle * shards / F.lit(2 * total))).cast("int"))
    counts = placed.groupBy("_part", "shard").count().orderBy("_part", "shard").collect()
    seen: dict[int, int] = {}
    first = []
    for row in counts:
        first.append((row["_part"], row["shard"], seen.get(row["shard"], 0)))
        seen[row["shard"]] = seen.get(row["shard"], 0) + row["count"]
    firsts = spark.createDataFrame(first, "_part int, shard int, _first long")
    rank = F.row_number().over(Window.partitionBy("_part", "shard").orderBy(*order))
    return placed.withColumn("_rank", rank).join(F.broadcast(firsts), ["_part", "shard"]).withColumn("slot", F.col("_first") + F.col("_rank") - 1).select(*sized.columns, "shard", "slot")


def assign(docs: DataFrame, shards: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs with their shard and slot (columns of these names give way).  Rows with equal id, size and checksum are told apart by a number of their own."""
    kept = docs.select(*[c for c in docs.columns if c not in ("shard", "slot")])
    sized = measure(docs, id_col, text_col)
    nth = lambda *by: F.row_number().over(Window.partitionBy(*by).orderBy(*by))
    placed = plan(sized, shards, id_col)
    placed = placed.withColumn("nth", nth(id_col, "size", "text_crc32")).select(F.struct(id_col, "size", "text_crc32", "nth").alias("k"), "shard", "slot")
    raw = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    own = kept.select(F.struct(*kept.columns).alias("row"), F.col(id_col).alias("i"), (F.octet_length(raw).cast("long") + F.lit(OVERHEAD)).alias("s"), F.crc32(raw).alias("c"))
    own = own.withColumn("n", nth("i", "s", "c"))
    met = own.join(placed, F.col("i").eqNullSafe(F.col(f"k.{id_col}")) & (F.col("s") == F.col("k.size")) & (F.col("c") == F.col("k.text_crc32")) & (F.col("n") == F.col("k.nth")))
    return met.select("row.*", "shard", "slot")


def write(docs: DataFrame, path: str, shards: int, id_col: str = "doc_id", text_col: str = "text") -> None:
    """One folder for each shard, rows in slot order."""
    assign(docs, shards, id_col, text_col).repartition("shard").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = plan(measure(table(spark, sf_dir, "documents")), 40)
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


# the CRC-32 goes byte by byte through a table that its rule makes
OP4_SQL = """
WITH crc AS (
  SELECT list_transform(range(256), lambda c: list_reduce(range(8), lambda a, k: xor(a >> 1, 3988292384 * (a & 1)), c)) AS t
), d AS (
  SELECT doc_id, strlen(coalesce(text, '')) + 16 AS size, hex(encode(coalesce(text, ''))) AS h FROM documents
), e AS (
  SELECT doc_id, size, xor(list_reduce(list_transform(range(0, strlen(h) // 2), lambda i: ('0x' || substr(h, 2 * i + 1, 2))::BIGINT), lambda a, b: xor(t[(xor(a, b) & 255) + 1], a >> 8), 4294967295), 4294967295)::BIGINT AS text_crc32
  FROM d, crc
), s AS (
  SELECT *, sum(size) OVER (ORDER BY doc_id NULLS FIRST, text_crc32, size ROWS UNBOUNDED PRECEDING)::BIGINT AS upto, (SELECT sum(size) FROM d)::BIGINT AS total FROM e
), p AS (
  SELECT *, least(39, ((2 * upto - size) * 40) // (2 * total))::INT AS shard FROM s
)
SELECT doc_id, size::BIGINT AS size, text_crc32, 'bytes' AS law, shard, (row_number() OVER (PARTITION BY shard ORDER BY doc_id NULLS FIRST, text_crc32, size) - 1)::BIGINT AS slot, NULL::INT AS grown_shard FROM p
"""
