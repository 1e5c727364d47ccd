"""Tables, transaction sources and sinks."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        read_table(spark, sf_dir, name).createOrReplaceTempView(name)


@dataclass(frozen=True)
class Transactions:
    """df: (tid string, items array<string>, distinct and sorted, never empty); universe: (item), public.

    One row is the unit of privacy. The universe must not be derived from df: items outside it are
    dropped, and items of it that never occur stay possible outcomes.
    """

    df: DataFrame
    universe: DataFrame
    name: str = ""

    def cached(self) -> Transactions:
        from pyspark import StorageLevel

        return Transactions(self.df.persist(StorageLevel.MEMORY_AND_DISK), self.universe.persist(StorageLevel.MEMORY_AND_DISK), self.name)


def from_arrays(df: DataFrame, universe: DataFrame | None = None, name: str = "") -> Transactions:
    """From (tid, items): drops null items, repeats, items outside the universe, and empty rows."""
    items = F.array_sort(F.array_distinct(F.filter("items", lambda x: x.isNotNull())))
    clean = df.select(F.col("tid").cast("string").alias("tid"), items.alias("items")).filter(F.size("items") > 0)
    if universe is None:
        return Transactions(clean, clean.select(F.explode("items").alias("item")).distinct(), name)
    return from_rows(clean.select("tid", F.explode("items").alias("item")), "tid", "item", universe, name)


def from_rows(df: DataFrame, tid: str, item: str, universe: DataFrame | None = None, name: str = "") -> Transactions:
    """From one row for each item; without a public universe that of the data is taken (not private)."""
    rows = df.select(F.col(tid).cast("string").alias("tid"), F.col(item).cast("string").alias("item")).filter("tid IS NOT NULL AND item IS NOT NULL")
    if universe is not None:
        rows = rows.join(universe.select("item"), "item", "left_semi")
    grouped = rows.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    return Transactions(grouped, rows.select("item").distinct() if universe is None else universe.select("item").distinct(), name)


def from_delimited(spark: SparkSession, path: str, sep: str = " ", universe: DataFrame | None = None) -> Transactions:
    """Text lines of item names. Lines are named by their place in the read, so with few or many splits the
    names, and the items that truncation keeps, may differ; each line stays a transaction of its own."""
    lines = spark.read.text(path).select(F.monotonically_increasing_id().cast("string").alias("tid"), F.split("value", f"[{sep}]+").alias("items"))
    return from_arrays(lines.withColumn("items", F.filter("items", lambda x: x != "")), universe)


def save_release(df: DataFrame, path: str, form: str = "parquet") -> None:
    """Released itemsets; csv gets items as one text."""
    out = df.withColumn("items", F.array_join("items", " ")) if form == "csv" else df
    out.write.mode("overwrite").format(form).option("header", "true").save(path)


def session_transactions(events: DataFrame, gap: str = "30 minutes") -> Transactions:
    """Sessions of users as transactions of event types."""
    grouped = events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return from_arrays(grouped.select(F.concat_ws("@", F.col("user_id").cast("string"), F.col("w.start").cast("string")).alias("tid"), "items"))
