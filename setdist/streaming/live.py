"""Streams of points against sets that stand still."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setdist.operators.pairwise import MAX_GROUP_POINTS
from setdist.runtime import Scratch, ship_package
from setdist.sources.points import coords, dims


def event_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """The events as a file stream: set_id, pt_id, ts (TIMESTAMP, which watermarks need), c0, c1."""
    schema = spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(f"{path}*")  # a file or a folder of them
    hours = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) / 3.6e9D")
    return raw.select(F.col("user_id").alias("set_id"), F.col("event_id").alias("pt_id"), F.col("ts").cast("timestamp").alias("ts"), hours.alias("c0"), F.col("value").cast("double").alias("c1"))


def with_nearest(points: DataFrame, fixed: DataFrame) -> DataFrame:
    """The stream (or table) with nn, the distance to the nearest point of a set that stands still. Its
    number of points is checked, since every worker holds them; distances are taken in blocks of arrays."""
    from setdist.functions import arrays as A

    spark, d = fixed.sparkSession, dims(fixed)
    ship_package(spark)
    held = fixed.select(*coords(d)).limit(MAX_GROUP_POINTS + 1).collect()
    if not held or len(held) > MAX_GROUP_POINTS:
        raise ValueError(f"the fixed set must have 1 to {MAX_GROUP_POINTS} points")
    shared, names = spark.sparkContext.broadcast([tuple(r) for r in held]), coords(d)

    def find(batches):
        import numpy as np

        still = np.array(shared.value, float)
        for b in batches:
            at = np.stack([b.column(n).to_numpy(zero_copy_only=False) for n in names], 1) if b.num_rows else np.zeros((0, d))
            nn = np.sqrt(A.brute(at, still)) if b.num_rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(nn, pa.float64())], names=[*b.schema.names, "nn"])

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in points.schema) + ", nn double"
    return points.mapInArrow(find, schema)


def running_h(points: DataFrame, fixed: DataFrame) -> DataFrame:
    """set_id, h, n so far: the directed distance from each growing set to the fixed one. Exact at any
    time and in any order of arrival, since h of a union is the greatest of the parts'."""
    return with_nearest(points, fixed).groupBy("set_id").agg(F.max("nn").alias("h"), F.count("*").alias("n"))


def windowed_boxes(points: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Boxes and counts of each set by window of event time, once the watermark has passed."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    ends = [F.min("c0").alias("lo0"), F.max("c0").alias("hi0"), F.min("c1").alias("lo1"), F.max("c1").alias("hi1"), F.count("*").alias("n")]
    return points.withWatermark("ts", late).groupBy(window.alias("w"), "set_id").agg(*ends).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "set_id", "lo0", "hi0", "lo1", "hi1", "n")


def sessions(points: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    """Sessions of each set with its box in value."""
    s = F.session_window("ts", gap)
    return points.withWatermark("ts", late).groupBy(s.alias("w"), "set_id").agg(F.min("c1").alias("lo1"), F.max("c1").alias("hi1"), F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "set_id", "lo1", "hi1", "n")


def once_each(points: DataFrame, late: str = "1 day") -> DataFrame:
    return points.withWatermark("ts", late).dropDuplicatesWithinWatermark(["pt_id"])


def to_files(stream: DataFrame, name: str, mode: str) -> DataFrame:
    """Runs the stream over what is there and returns the rows of its batches from files in the shared folder; no
    row comes to the driver. In "append" all batches' rows count, in "complete" the last batch's; in "update"
    a later batch's row is beside the earlier one's."""
    spark = stream.sparkSession
    scratch = Scratch(spark, name)
    numbers: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{scratch.root}/out/batch={number}")
        numbers.append(number)

    query = stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", f"{scratch.root}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    if not numbers:
        return spark.createDataFrame([], stream.schema)
    wanted = numbers[-1:] if mode == "complete" else numbers
    return spark.read.schema(stream.schema).parquet(*[f"{scratch.root}/out/batch={n}" for n in wanted])


def search_each_batch(stream: DataFrame, history: DataFrame, k: int, put) -> object:
    """A writer that, for each batch, finds the history sets most like each set of it (from the incomplete set into
    whole ones, but not the one of its own id) in one join, and hands the batch's number and a table of q_id, rank,
    set_id and dist to `put`."""
    from setdist.plans.search import traj_knn_join

    def each(batch: DataFrame, number: int) -> None:
        rows = Scratch(batch.sparkSession, "batch").put(batch, "rows")
        put(number, traj_knn_join(rows, history, "from", k))

    return stream.writeStream.foreachBatch(each)


def stateful_h(points: DataFrame, fixed: DataFrame) -> DataFrame:
    """running_h with its own state by set (the greatest nn and the count so far), for sessions whose state
    store is RocksDB. Rows in any order give the same."""
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor

    class Greatest(StatefulProcessor):
        def init(self, handle) -> None:
            self.best = handle.getValueState("best", "h double, n long")

        def handleInputRows(self, key, rows, timers):  # noqa: N802  the name that Spark calls
            h, n = self.best.get() if self.best.exists() else (float("-inf"), 0)
            for part in rows:
                h, n = max(h, float(part["nn"].max())), n + len(part)
            self.best.update((h, n))
            yield pd.DataFrame({"set_id": [key[0]], "h": [h], "n": [n]})

        def close(self) -> None:
            pass

    near = with_nearest(points, fixed).select("set_id", "nn")
    kind = points.schema["set_id"].dataType.simpleString()
    return near.groupBy("set_id").transformWithStateInPandas(statefulProcessor=Greatest(), outputStructType=f"set_id {kind}, h double, n long", outputMode="Update", timeMode="None")
