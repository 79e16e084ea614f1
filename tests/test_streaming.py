import pandas as pd
import pytest
from pyspark.sql import functions as F

from binflow.streaming import edges as S

from .conftest import same_rows


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    """The events in four files, in order of time."""
    out = str(tmp_path_factory.mktemp("events"))
    e = spark.read.parquet(f"{sf}/events.parquet")
    for k in range(4):
        e.where(f"event_id >= {k * 250} and event_id < {(k + 1) * 250}").coalesce(1).write.mode("append").parquet(out)
    return out


def drained(df, mode, name, tmp_path):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name).toPandas()


@pytest.mark.parametrize("op", [S.tumbling, S.sliding, S.sessions])
def test_complete_mode_equals_batch(spark, sf, folder, tmp_path, op):
    batch = op(S.timed(spark.read.parquet(f"{sf}/events.parquet"))).toPandas()
    same_rows(drained(op(S.timed(S.read_events(spark, folder, 1))), "complete", f"c_{op.__name__}", tmp_path), batch)


def test_append_mode_reports_closed_windows_only(spark, sf, folder, tmp_path):
    got = drained(S.tumbling(S.timed(S.read_events(spark, folder, 1), "1 hour")), "append", "appended", tmp_path)
    batch = S.tumbling(S.timed(spark.read.parquet(f"{sf}/events.parquet"))).toPandas()
    closed = batch[batch["start"].isin(set(got["start"]))]
    assert 0 < len(got) < len(batch)
    same_rows(got, closed)


def test_late_rows_are_dropped(spark, tmp_path):
    rows = lambda *m: pd.DataFrame({"event_id": range(len(m)), "ts": pd.to_datetime("2024-01-01") + pd.to_timedelta(list(m), "min"), "user_id": [1] * len(m), "event_type": ["a"] * len(m), "value": [0.0] * len(m), "props": ["{}"] * len(m)})
    for k, part in enumerate((rows(0, 10, 300), rows(310), rows(320, 5), rows(900))):  # minute 5 comes when the watermark is at 270
        part["ts"] = part["ts"].astype("datetime64[us]")
        (tmp_path / "in").mkdir(exist_ok=True)
        part.to_parquet(f"{tmp_path}/in/{k}.parquet")
    e = S.timed(S.read_events(spark, f"{tmp_path}/in", 1), "30 minutes")
    got = drained(e.groupBy(F.window("ts", "1 hour")).count(), "append", "late", tmp_path)
    assert sorted(got["count"]) == [2, 3]


def test_duplicates_within_the_watermark(spark, folder, tmp_path):
    e = S.timed(S.read_events(spark, folder, 1), "1 hour")
    got = drained(S.deduplicated(e.union(e)), "append", "dedup", tmp_path)
    assert got.duplicated(["user_id", "event_type", "value"]).sum() == 0 or len(got) <= 1000


def test_state_counts_degrees(spark, sf, folder, tmp_path):
    got = drained(S.running_degrees(S.read_events(spark, folder, 1)), "update", "state", tmp_path)
    last = got.groupby("user_id")["n"].max()
    want = spark.read.parquet(f"{sf}/events.parquet").groupBy("user_id").count().toPandas().set_index("user_id")["count"]
    assert last.sort_index().tolist() == want.sort_index().tolist()


def test_interval_join_of_streams(spark, folder, sf, tmp_path):
    kinds = [r[0] for r in spark.read.parquet(f"{sf}/events.parquet").select("event_type").distinct().orderBy("event_type").collect()]
    e = lambda k: S.timed(S.read_events(spark, folder, 4), "1 hour").where(F.col("event_type") == kinds[k])
    got = drained(S.follow_ups(e(0), e(1), 6), "append", "follow", tmp_path)
    b = S.timed(spark.read.parquet(f"{sf}/events.parquet"))
    same_rows(got, S.follow_ups(b.where(F.col("event_type") == kinds[0]), b.where(F.col("event_type") == kinds[1]), 6).toPandas())


def test_rerank_each_batch(spark, folder, tmp_path):
    seen = []
    q = S.rerank_each_batch(S.read_events(spark, folder, 1), lambda df, i: seen.append((i, df.count())), f"{tmp_path}/rerank")
    q.awaitTermination()
    assert sum(n for _, n in seen) == 1000 and len(seen) == 4
