"""Releases over windows of an event stream."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter

from shroudset.operators.budget import Ledger
from shroudset.plans.pipeline import MinerConfig, mine_topk
from shroudset.sources.tables import from_arrays


def stream_events(spark: SparkSession, path: str, like: DataFrame, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files of a folder as a stream, oldest first."""
    return spark.readStream.schema(like.schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def windowed_transactions(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour", gap: str | None = None) -> DataFrame:
    """(start, tid, items): event types of a user in a window are one transaction.

    tumbling (size), sliding (size, slide) or session (gap) windows. A window is finished once the
    watermark has passed it; rows that come later are dropped and never change a finished window.
    """
    marked = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    window = F.session_window("ts", gap) if gap else F.window("ts", size, slide) if slide else F.window("ts", size)
    grouped = marked.groupBy(window.alias("w"), "user_id").agg(F.collect_set("event_type").alias("items"))
    return grouped.select(F.col("w.start").alias("start"), F.concat_ws("@", F.col("user_id").cast("string"), F.col("w.start").cast("string")).alias("tid"), F.array_sort("items").alias("items"))


def window_budget(eps: float, size_s: float, slide_s: float | None = None) -> float:
    """Budget of one window. A transaction lies in one tumbling window (disjoint: full budget), or in size / slide sliding ones."""
    return eps if not slide_s else eps / -(-size_s // slide_s)


def release_windows(closed: DataFrame, universe: DataFrame, k: int, eps: float, seed: object, sink: Callable[[DataFrame, object], None], cfg: MinerConfig | None = None) -> DataStreamWriter:
    """Writes a release for every finished window: append mode gives each window exactly once.

    The seed is that of stream and window, so a repeated batch repeats its release and spends nothing more. A
    private release needs `cfg.key`, a secret that the caller stores: a fresh one would give a repeated batch
    other noise, which would be spent again.
    The unit of privacy is a user in a window; over the windows of one user budgets add up.
    """
    if cfg is not None and cfg.private and not cfg.key:
        raise ValueError("private releases of a stream need MinerConfig.key")
    done: set[object] = set()

    def one_batch(batch: DataFrame, _: int) -> None:
        batch = batch.persist()
        for row in batch.select("start").distinct().orderBy("start").collect():  # a few windows close at a time
            start = row["start"]
            if start in done:
                continue
            tx = from_arrays(batch.filter(F.col("start") == F.lit(start)).select("tid", "items"), universe)
            result = mine_topk(tx, k, eps, f"{seed}@{start}", cfg)
            result.ledger.unit = "user-window"
            sink(result.frame(batch.sparkSession).withColumn("start", F.lit(start)), start)
            done.add(start)
        batch.unpersist()

    return closed.writeStream.outputMode("append").foreachBatch(one_batch)


def stream_ledger(spark: SparkSession, eps: float, windows: int) -> DataFrame:
    """Disjoint windows compose in parallel."""
    ledger = Ledger(eps, unit="user-window")
    ledger.parallel("windows", [eps] * windows, "release of each window")
    return ledger.frame(spark)
