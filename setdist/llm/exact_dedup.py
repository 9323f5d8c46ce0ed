"""Exact duplicates: a 128-bit content hash groups texts, bytes inside the groups decide."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setdist.llm.common import id_and_text, salted_pair
from setdist.runtime import Scratch


def content_hash(text: Column) -> Column:
    return F.unhex(F.md5(text.cast("binary")))


def exact_duplicates(docs: DataFrame, keep: str = "min", digest: Callable[[Column], Column] = content_hash) -> DataFrame:
    """A row per row of `docs` (doc_id, text): doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when their bytes are; a null text counts as empty. Of a group the row with the
    smallest (`keep="min"`) or largest ("max") doc_id stays. Rows that repeat both doc_id and text
    are one document: each counts in group_size and all get the same decision. A null doc_id never
    wins over another one; if a group has no other, its keep_id is null and its rows are kept.
    Other columns, whatever their names, are not read. An empty table gives an empty one.

    Hashes are grouped with map-side sums, so a hot group costs a row a task. The bytes are compared
    by the least and greatest text of each hash, of parts of hot groups first. Hashes with two texts
    (never seen with md5 on honest data) are grouped by the text itself."""
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "exact")
    best = {"min": F.min, "max": F.max}[keep]
    base = id_and_text(docs)
    hashed = base.withColumn("h", digest(F.col("text")))
    groups = scratch.put(hashed.groupBy("h").agg(F.count("*").alias("n"), best("doc_id").alias("keep_id")).filter("n > 1"), "groups")
    rows = base.count()
    members, parts = salted_pair(hashed.select("doc_id", "h", "text"), groups, "h", "n", rows)
    ends = [F.min("lo").alias("lo"), F.max("hi").alias("hi")]
    several = members.join(parts.select("h", "salt"), ["h", "salt"], "left_semi").select("h", "salt", F.col("text").alias("lo"), F.col("text").alias("hi"))
    mixed = scratch.put(several.groupBy("h", "salt").agg(*ends).groupBy("h").agg(*ends).filter("lo <> hi").select("h"), "mixed")

    light = hashed.select("doc_id", "h", F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256"))
    left, right = salted_pair(light, groups, "h", "n", rows)
    clean = left.join(right, ["h", "salt"], "left")
    if not mixed.isEmpty():
        clean = clean.join(mixed, "h", "left_anti")
    out = clean.select("doc_id", "n", F.when(F.col("n").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"), "text_sha256")
    if not mixed.isEmpty():
        inside = hashed.join(mixed, "h", "left_semi")
        true = inside.groupBy("text").agg(F.count("*").alias("n"), best("doc_id").alias("keep_id"))
        out = out.unionByName(inside.join(true, "text").select("doc_id", "n", "keep_id", F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256")))
    return out.select("doc_id", "keep_id", F.coalesce("n", F.lit(1)).cast("long").alias("group_size"), F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def without_exact_duplicates(docs: DataFrame, keep: str = "min") -> DataFrame:
    """`docs` with all its columns, less the rows that exact_duplicates() does not keep. Of rows that
    repeat both doc_id and text one stays; only such rows are gathered for that. Rows go by doc_id and
    text, so another text under the same doc_id is judged by itself and a null doc_id like any other."""
    scratch = Scratch(docs.sparkSession, "kept")
    told = scratch.put(exact_duplicates(docs, keep).select("doc_id", "kept", "text_sha256"), "told")
    gone = told.filter("not kept").select(F.col("doc_id").alias("_gone"), F.col("text_sha256").alias("_key")).distinct()
    key = F.sha2(F.coalesce(docs["text"], F.lit("")).cast("binary"), 256)
    left = docs.join(gone, docs["doc_id"].eqNullSafe(F.col("_gone")) & (key == F.col("_key")), "left_anti")
    again = scratch.put(told.filter("kept").groupBy("doc_id", "text_sha256").count().filter("count > 1").select(F.col("doc_id").alias("_again")).distinct(), "again")
    if again.isEmpty():
        return left
    same = docs["doc_id"].eqNullSafe(F.col("_again"))
    once = left.join(again, same, "left_semi").withColumn("_text", F.coalesce("text", F.lit(""))).dropDuplicates(["doc_id", "_text"]).drop("_text")
    return left.join(again, same, "left_anti").unionByName(once)
