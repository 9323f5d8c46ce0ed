"""Sharding by balanced label propagation: documents linked by equal texts move to the shard most of
them are in, under quotas, and the others fill the shards to sizes at most one row apart."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from setdist.llm.common import id_and_text, salted_pair
from setdist.runtime import Scratch

SHARDS, ROUNDS = 24, 6
#: Parts a shard's rows are numbered in, side by side.
PARTS = 256
#: A group larger than this share of a shard is moved in pieces.
PIECE_SHARE = 4
LAW = "rows"


def _start(shards: int):
    return F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(shards)).cast("int")


def cut_edges(placed: DataFrame) -> DataFrame:
    """n_links (documents less groups, of the groups of `g`) and n_cut (shards less one, summed): a
    group in one shard cuts nothing."""
    spread = placed.groupBy("g", "shard").agg(F.count("*").alias("n")).groupBy("g").agg(F.sum("n").alias("n"), F.count("*").alias("s"))
    return spread.agg(F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("n_links"), F.coalesce(F.sum(F.col("s") - 1), F.lit(0)).alias("n_cut"))


def place(docs: DataFrame, shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """Per row of `docs`: doc_id, size (UTF-8 bytes and 8), text_crc32, law ("rows"), shard, slot
    (from 0 without gaps in a shard), grown_shard (null: the law of keys does not hold).

    The shards' numbers of rows differ by one at most. Documents with equal texts (a null text is
    empty) are linked; a group larger than a quarter of a shard moves in pieces. What does not fit
    a shard at the end, single documents first, goes to the shards that have room, by running
    counts of parts; rows are numbered in PARTS parts of a shard side by side. Repeated rows are
    placed each; null ids come first. The same table gives the same placing."""
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "shards")
    base = id_and_text(docs)
    facts = base.select("doc_id", F.unhex(F.md5(F.col("text").cast("binary"))).alias("g"), (F.octet_length("text") + 8).cast("long").alias("size"), F.crc32(F.col("text").cast("binary")).alias("text_crc32"))
    facts = scratch.put(facts, "facts")
    total = facts.count()
    quota = [total // shards + (s < total % shards) for s in range(shards)]
    capacity = total // shards
    groups = scratch.put(facts.groupBy("g").agg(F.count("*").alias("n")).filter("n > 1"), "groups")
    left, right = salted_pair(facts, groups, "g", "n", total)
    piece_rows = max(1, capacity // PIECE_SHARE)
    pieces = F.ceil(F.col("n") / piece_rows)
    piece = F.when(F.col("n").isNotNull(), F.xxhash64("g", F.when(pieces > 1, F.pmod(F.xxhash64("doc_id", F.lit(3)), pieces)).otherwise(F.lit(0))))
    marked = scratch.put(left.join(right, ["g", "salt"], "left").select("doc_id", "g", "size", "text_crc32", piece.alias("piece"), _start(shards).alias("shard")), "marked")
    scratch.drop("facts")

    # pieces move as wholes, so their shares of each shard are all that the rounds need
    start = marked.filter("piece is not null").groupBy("piece", "shard").agg(F.count("*").alias("n"))
    final = scratch.put(settle(scratch.put(start, "start"), capacity, shards, scratch, rounds), "final")
    at = F.when(F.col("piece").isNotNull(), F.xxhash64("piece", "shard")).otherwise(F.xxhash64("doc_id", F.lit(13)))
    a, b = salted_pair(marked.withColumn("at", at), final.withColumn("at", F.xxhash64("piece", "shard")), "at", "n", total)
    moved = a.join(b.select("at", "salt", "piece", "shard", "to"), ["at", "salt", "piece", "shard"], "left").select("doc_id", "size", "text_crc32", F.coalesce("to", "shard").alias("shard"), F.col("piece").isNull().cast("int").alias("single"))
    return _filled(moved, quota, shards, scratch)


def settle(now: DataFrame, capacity: int, shards: int, scratch: Scratch, rounds: int = ROUNDS) -> DataFrame:
    """(piece, shard, n, to): where the n rows of each piece that start in `shard` end.

    A round counts each piece's rows by where they are, names the shard with most (equals: one by
    a hash of the piece), and lets pieces move there as far as the shard has room beside the linked
    rows that stay; where more want in, a hash picks the share that fits. Two rows for each shard
    come to the driver a round. It ends when nothing moves, or after `rounds`."""
    now = now.withColumn("to", F.col("shard"))
    for k in range(rounds):
        here = now.groupBy("piece", "to").agg(F.sum("n").alias("n"))
        tie = F.pmod(F.col("to") + F.xxhash64("piece", F.lit(k)), F.lit(shards))
        best = here.groupBy("piece").agg(F.max_by("to", F.struct("n", tie)).alias("want"))
        flows = scratch.put(now.join(best, "piece"), f"flows{k}")
        moves = F.col("to") != F.col("want")
        tally = flows.groupBy("want").agg(F.sum(F.when(moves, F.col("n")).otherwise(0)).alias("in"), F.sum(F.when(moves, 0).otherwise(F.col("n"))).alias("stay")).collect()
        if not any(r["in"] for r in tally):
            break
        chance = {r["want"]: min(1.0, max(0, capacity - r["stay"]) / r["in"]) if r["in"] else 1.0 for r in tally}
        drawn = F.pmod(F.xxhash64("piece", F.lit(100 + k)), F.lit(1 << 20))
        admitted = F.create_map(*[F.lit(x) for s in range(shards) for x in (s, int(chance.get(s, 1.0) * (1 << 20)))])
        now = scratch.put(flows.select("piece", "shard", "n", F.when(drawn < admitted[F.col("want")], F.col("want")).otherwise(F.col("to")).alias("to")), f"now{k}")
        scratch.drop(f"flows{k}")
        if k:
            scratch.drop(f"now{k - 1}")
    return now


def _filled(moved: DataFrame, quota: list[int], shards: int, scratch: Scratch) -> DataFrame:
    """Final shards and slots. Rows of a shard are ranked, linked ones first; ranks past the quota
    fill the other shards' room in order."""
    part = F.pmod(F.xxhash64("doc_id", "text_crc32", F.lit(9)), F.lit(PARTS)).cast("int")
    rows = scratch.put(moved.withColumn("part", part), "moved")
    # SHARDS x 2 x PARTS rows, whatever the input
    counts = {(r["shard"], r["single"], r["part"]): r["n"] for r in rows.groupBy("shard", "single", "part").agg(F.count("*").alias("n")).collect()}
    offsets, load = [], [0] * shards
    for key in sorted(counts):
        offsets.append((*key, load[key[0]]))
        load[key[0]] += counts[key]
    over, room, before = [max(0, n - q) for n, q in zip(load, quota, strict=True)], [max(0, q - n) for n, q in zip(load, quota, strict=True)], [0] * shards
    for s in range(1, shards):
        before[s] = before[s - 1] + over[s - 1]
    fills, at = [], 0  # (from, to, shard): numbers of spilled rows that go to a shard
    for s in range(shards):
        if room[s]:
            fills.append((at, at + room[s], s))
            at += room[s]
    spark = moved.sparkSession
    table = spark.createDataFrame(offsets, "shard int, single int, part int, offset long")
    number = F.row_number().over(Window.partitionBy("shard", "single", "part").orderBy("doc_id", "text_crc32", "size")) - 1
    ranked = rows.withColumn("r", number).join(F.broadcast(table), ["shard", "single", "part"]).withColumn("rank", F.col("r") + F.col("offset"))
    pick = lambda values: F.element_at(F.array(*map(F.lit, values)), F.col("shard") + 1)
    spilled = F.when(F.col("rank") >= pick(quota), F.col("rank") - pick(quota) + pick(before))
    ranked = ranked.withColumn("spill", spilled)
    shard, slot = F.col("shard"), F.col("rank")
    for lo, hi, s in fills:
        inside = (F.col("spill") >= lo) & (F.col("spill") < hi)
        shard, slot = F.when(inside, F.lit(s)).otherwise(shard), F.when(inside, F.col("spill") - lo + load[s]).otherwise(slot)
    return ranked.select("doc_id", "size", "text_crc32", F.lit(LAW).alias("law"), shard.cast("int").alias("shard"), slot.cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
