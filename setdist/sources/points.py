"""Point sets as DataFrames: set_id, pt_id, c0, c1, ... with DOUBLE coordinates."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


@dataclass(frozen=True)
class PointSpec:
    """How a table becomes points: the set's key, the point's id and its coordinates, as column
    expressions. Rows with a null or NaN coordinate or key go (`bad="drop"`) or fail the job."""

    set_id: Column | str
    pt_id: Column | str
    coords: list[Column | str] = field(default_factory=list)
    bad: str = "drop"

    def apply(self, rows: DataFrame) -> DataFrame:
        if not self.coords or self.bad not in ("drop", "fail"):
            raise ValueError("a spec needs coordinates and bad = drop or fail")
        as_column = lambda c: F.col(c) if isinstance(c, str) else c
        out = rows.select(as_column(self.set_id).alias("set_id"), as_column(self.pt_id).cast("long").alias("pt_id"), *[as_column(c).cast("double").alias(f"c{i}") for i, c in enumerate(self.coords)])
        good = F.col("set_id").isNotNull()
        for i in range(len(self.coords)):
            good = good & F.col(f"c{i}").isNotNull() & ~F.isnan(f"c{i}")
        if self.bad == "drop":
            return out.filter(good)
        return out.withColumn("c0", F.when(good, F.col("c0")).otherwise(F.raise_error(F.lit("a point has a null or NaN coordinate or no set")).cast("double")))


def dims(points: DataFrame) -> int:
    return sum(c[0] == "c" and c[1:].isdigit() for c in points.columns)


def coords(d: int) -> list[str]:
    return [f"c{i}" for i in range(d)]


def load_points(spark: SparkSession, path: str, spec: PointSpec, min_points: int = 0, fmt: str = "parquet") -> DataFrame:
    """Parquet, or CSV and JSON with inferred types; sets of fewer than `min_points` points go."""
    reader = spark.read.option("header", "true").option("inferSchema", "true") if fmt == "csv" else spark.read
    return sets_with(spec.apply(reader.format(fmt).load(path)), min_points)


def save_points(points: DataFrame, path: str, partitioned: bool = False) -> None:
    writer = points.write.mode("overwrite")
    (writer.partitionBy("set_id") if partitioned else writer).parquet(path)


def sets_with(points: DataFrame, min_points: int) -> DataFrame:
    if min_points <= 1:
        return points
    large = points.groupBy("set_id").agg(F.count("*").alias("_n")).filter(F.col("_n") >= min_points).select("set_id")
    return points.join(large, "set_id", "left_semi")


def resample(points: DataFrame, size: int) -> DataFrame:
    """`size` points of each set at even steps of pt_id order; smaller sets stay whole."""
    w = Window.partitionBy("set_id")
    ranked = points.withColumn("_r", F.row_number().over(w.orderBy("pt_id"))).withColumn("_n", F.count("*").over(w))
    step = lambda r: F.floor(r * F.lit(size).cast("long") / F.col("_n"))
    return ranked.filter((F.col("_n") <= size) | (step(F.col("_r")) > step(F.col("_r") - 1))).drop("_r", "_n")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _hours(ts: str, since: str) -> str:
    return f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'{since}', {ts}) / 3.6e9D"


def events(spark, sf_dir):
    """P1: a user's events as hours and value."""
    return PointSpec("user_id", "event_id", [F.expr(_hours("ts", "2024-01-01 00:00:00")), F.col("value")]).apply(table(spark, sf_dir, "events"))


def events_by_day(spark, sf_dir):
    """P1d: a user's day as hours in the day and value."""
    day = F.expr("user_id * 1000 + datediff(cast(ts as date), DATE'2024-01-01')")
    hour = F.expr("timestampdiff(MICROSECOND, date_trunc('day', ts), ts) / 3.6e9D")
    return PointSpec(day, "event_id", [hour, F.col("value")]).apply(table(spark, sf_dir, "events"))


def events_by_minute(spark, sf_dir):
    """P1m: the events of each minute of the hour as hours and value: 60 sets."""
    return PointSpec(F.minute("ts").cast("long"), "event_id", [F.expr(_hours("ts", "2024-01-01 00:00:00")), F.col("value")]).apply(table(spark, sf_dir, "events"))


_LINE = ["l_quantity", "l_extendedprice"]


def _lines(spark, sf_dir, key: Column, extra=()):
    rows = table(spark, sf_dir, "lineitem").withColumn("_set", key)
    order = Window.partitionBy("_set").orderBy(*sorted(c for c in rows.columns if c != "_set"))
    return PointSpec("_set", F.row_number().over(order), [F.col("l_quantity"), F.col("l_extendedprice") / 1000, *extra]).apply(rows)


def lineitem(spark, sf_dir):
    """P2: lines of four suppliers as quantity and price."""
    return _lines(spark, sf_dir, F.expr("l_suppkey div 4"))


def lineitem_by_supplier(spark, sf_dir):
    """P2s: of one supplier."""
    return _lines(spark, sf_dir, F.col("l_suppkey"))


def lineitem_by_flag(spark, sf_dir):
    """P2f: of a flag and status, without numbering: sets of a share of the whole table."""
    rows = table(spark, sf_dir, "lineitem")
    return PointSpec(F.concat("l_returnflag", "l_linestatus"), F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"), [F.col("l_quantity"), F.col("l_extendedprice") / 1000]).apply(rows)


def lineitem_3d(spark, sf_dir):
    return _lines(spark, sf_dir, F.col("l_suppkey"), [F.col("l_discount") * 100])


def embeddings(d: int) -> Callable:
    """P3: the first d entries, by label."""
    return lambda spark, sf_dir: PointSpec("label", "vec_id", [F.col("embedding")[i].cast("double") for i in range(d)]).apply(table(spark, sf_dir, "embeddings"))


def customers(spark, sf_dir):
    """P4, X: a nation's customers as nation and balance."""
    return PointSpec(F.col("c_nationkey"), "c_custkey", [F.col("c_nationkey"), F.col("c_acctbal") / 1000]).apply(table(spark, sf_dir, "customer"))


def suppliers(spark, sf_dir):
    """P4, Y."""
    return PointSpec(F.col("s_nationkey"), "s_suppkey", [F.col("s_nationkey"), F.col("s_acctbal") / 1000]).apply(table(spark, sf_dir, "supplier"))


def orders(spark, sf_dir):
    """P5: a customer's orders as time and price."""
    return PointSpec("o_custkey", "o_orderkey", [F.expr("timestampdiff(DAY, TIMESTAMP_NTZ'1995-01-01 00:00:00', o_orderdate) / 10D"), F.col("o_totalprice") / 1000]).apply(table(spark, sf_dir, "orders"))


def parts(spark, sf_dir):
    """P6: a brand's parts as size and price."""
    return PointSpec("p_brand", "p_partkey", [F.col("p_size"), F.col("p_retailprice") - 900]).apply(table(spark, sf_dir, "part"))


def _text_shape(text: str) -> list[Column]:
    return [F.length(text) / 1000, (F.length(text) - F.length(F.translate(text, " ", ""))) / 100]


def documents_by_lang(spark, sf_dir):
    """P7: documents as length and spaces."""
    return PointSpec("lang", "doc_id", _text_shape("text")).apply(table(spark, sf_dir, "documents"))


def documents_by_toxic(spark, sf_dir):
    """P8: labelled documents, toxic and not."""
    return PointSpec("toxic", "doc_id", _text_shape("text")).apply(table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").select("doc_id", "toxic"), "doc_id"))


def conversations(spark, sf_dir):
    """P9: a conversation's turns as place and length."""
    return PointSpec("conv_id", "turn", [F.col("turn"), F.length("text") / 100]).apply(table(spark, sf_dir, "conversations"))


def pages_and_items(spark, sf_dir):
    """P10: pages (0) and benchmark items (1) as length and spaces."""
    def shape(rows, key, pt, text):
        return PointSpec(F.lit(key), pt, [F.length(text) / 100, (F.length(text) - F.length(F.translate(text, " ", ""))) / 10]).apply(rows)

    return shape(table(spark, sf_dir, "pages"), 0, "page_id", "html").unionByName(shape(table(spark, sf_dir, "benchmark"), 1, "item_id", "text"))
