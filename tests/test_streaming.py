import datetime as dt

from pyspark.sql import functions as F

from shroudset.sources.tables import read_table
from shroudset.streaming.windows import release_windows, stream_events, stream_ledger, window_budget, windowed_transactions


def test_windows_are_released_once_and_late_rows_change_nothing(spark, small, tmp_path):
    events = read_table(spark, small, "events").select("ts", "user_id", "event_type")
    first = events.agg(F.min("ts")).first()[0]
    days = F.datediff("ts", F.lit(first))
    some = events.filter(days < 4)
    for k in range(4):
        some.filter(days == k).coalesce(1).write.parquet(str(tmp_path / "in" / f"{k}"))
    late = some.filter(days == 0).limit(1).withColumn("user_id", F.lit(10**9).cast("long"))
    end = spark.createDataFrame([(first + dt.timedelta(days=30), 1, "end")], events.schema)
    folder = tmp_path / "flat"
    folder.mkdir()
    for k, part in enumerate([some.filter(days == 0), some.filter(days == 1), some.filter(days >= 2), late, end]):
        part.coalesce(1).write.parquet(str(tmp_path / f"w{k}"))
        next((tmp_path / f"w{k}").glob("part-*")).rename(folder / f"{k}.parquet")
        import os

        os.utime(folder / f"{k}.parquet", (1_700_000_000 + 100 * k,) * 2)
    universe = spark.createDataFrame([(x[0],) for x in events.select("event_type").distinct().collect()], "item string")
    out = {}
    closed = windowed_transactions(stream_events(spark, str(folder), events))
    seen = {}
    q = release_windows(closed, universe, 3, 100.0, 1, lambda df, start: (seen.setdefault(start, []).append(1), out.setdefault(start, df.collect()))).option("checkpointLocation", str(tmp_path / "cp")).start()
    q.processAllAvailable()
    q.stop()
    assert len(out) >= 3 and all(len(v) == 1 for v in seen.values())
    assert not any("1000000000" in str(r) for rows in out.values() for r in rows)


def test_budgets(spark):
    assert window_budget(1.0, 86400) == 1.0
    assert window_budget(1.0, 86400, 21600) == 0.25
    assert stream_ledger(spark, 1.0, 7).first()["epsilon"] == 1.0
