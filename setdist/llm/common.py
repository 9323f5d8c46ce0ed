"""Pieces that several operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A group that holds at least one row in so many is heavy; so there are never more heavy groups.
HEAVY_SHARE = 1000
#: A heavy group has this many rows at least.
HEAVY_ROWS = 500
#: Parts that a heavy group's rows are dealt to.
SALTS = 64


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_and_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that count, null texts as empty ones."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def held_out(id_col: Column) -> Column:
    return F.pmod(F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")), F.lit(5)) == 0


def heavy_bound(rows: int) -> int:
    return max(HEAVY_ROWS, -(-rows // HEAVY_SHARE))


def salted_pair(left: DataFrame, groups: DataFrame, key: str, size: str, rows: int) -> tuple[DataFrame, DataFrame]:
    """`left` and `groups` (a row a key, with its number of rows) with a column `salt` to join on
    beside the key. Rows of heavy keys are dealt to SALTS parts by their place, so no task gets a whole hot
    group, even one of equal rows. `left` must read files, so that a row has the same place each time.
    `rows` bounds the rows of `left`; so at most HEAVY_SHARE keys are heavy, and they are broadcast."""
    bound = heavy_bound(rows)
    heavy = groups.filter(F.col(size) >= bound).select(F.col(key).alias("_heavy"))
    salt = F.when(F.col("_heavy").isNotNull(), F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)).cast("int")).otherwise(F.lit(0))
    dealt = left.join(F.broadcast(heavy), left[key] == F.col("_heavy"), "left").withColumn("salt", salt).drop("_heavy")
    parts = F.when(F.col(size) >= bound, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    return dealt, groups.withColumn("salt", F.explode(parts))
