"""Measurements: trials, preparation, and communication read from Spark's own event log."""

from __future__ import annotations

import json
import re
import time
from collections import defaultdict
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def trials(run: Callable[[], DataFrame], times: int = 3) -> float:
    """Mean seconds of writing the result nowhere, after one run that is not counted."""
    out = []
    for i in range(times + 1):
        t = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        out.append(time.perf_counter() - t)
    return sum(out[1:]) / times


def preparation(build: Callable[[], object]) -> tuple[object, float]:
    """What ``build`` gives, and the seconds it took."""
    t = time.perf_counter()
    made = build()
    return made, time.perf_counter() - t


class group:
    """Jobs started within belong to a named group, under which ``comm`` finds them."""

    def __init__(self, spark: SparkSession, name: str):
        self.sc, self.name = spark.sparkContext, name

    def __enter__(self):
        self.sc.setJobGroup(self.name, self.name)
        return self

    def __exit__(self, *_):
        self.sc.setLocalProperty("spark.jobGroup.id", None)


def comm(spark: SparkSession, log: str) -> DataFrame:
    """group_id, tasks, shuffle_write_bytes, shuffle_write_rows, shuffle_read_bytes, input_bytes, spill_bytes, run_ms of an event log
    (read by Spark, line by line JSON of a declared schema)."""
    jobs = "Event string, `Stage IDs` array<long>, Properties map<string,string>"
    task = (
        "Event string, `Stage ID` long, `Task Metrics` struct<`Executor Run Time`: long, `Disk Bytes Spilled`: long, "
        "`Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: long, `Shuffle Records Written`: long>, "
        "`Shuffle Read Metrics`: struct<`Remote Bytes Read`: long, `Local Bytes Read`: long>, `Input Metrics`: struct<`Bytes Read`: long>>"
    )
    j = spark.read.schema(jobs).json(log).where("Event = 'SparkListenerJobStart'")
    j = j.select(F.explode("Stage IDs").alias("stage"), F.element_at("Properties", "spark.jobGroup.id").alias("group_id")).where("group_id is not null").distinct()
    t = spark.read.schema(task).json(log).where("Event = 'SparkListenerTaskEnd'").select(F.col("Stage ID").alias("stage"), F.col("Task Metrics").alias("m"))
    w, r = F.col("m")["Shuffle Write Metrics"], F.col("m")["Shuffle Read Metrics"]
    s = lambda c: F.coalesce(F.sum(c), F.lit(0))
    return t.join(j, "stage").groupBy("group_id").agg(
        F.count("*").alias("tasks"), s(w["Shuffle Bytes Written"]).alias("shuffle_write_bytes"), s(w["Shuffle Records Written"]).alias("shuffle_write_rows"),
        s(r["Remote Bytes Read"] + r["Local Bytes Read"]).alias("shuffle_read_bytes"), s(F.col("m")["Input Metrics"]["Bytes Read"]).alias("input_bytes"),
        s(F.col("m")["Disk Bytes Spilled"]).alias("spill_bytes"), s(F.col("m")["Executor Run Time"]).alias("run_ms"),
    )


def moved(log: str) -> dict[str, dict[str, float]]:
    """By job group of one local run's log, read on the driver: shuffle bytes, rows (read, shuffled: what an engine of rows has in
    place of instructions) and executor CPU seconds."""
    stage_group: dict[int, str] = {}
    out: dict[str, dict[str, float]] = defaultdict(lambda: {"shuffle_bytes": 0, "rows": 0, "cpu_s": 0.0})
    for line in Path(log).open():
        e = json.loads(line)
        if e["Event"] == "SparkListenerJobStart" and (g := (e.get("Properties") or {}).get("spark.jobGroup.id")):
            stage_group |= {s: g for s in e["Stage IDs"]}
        elif e["Event"] == "SparkListenerTaskEnd" and (g := stage_group.get(e["Stage ID"])):
            m = e.get("Task Metrics") or {}
            write, read, scan = (m.get(k, {}) for k in ("Shuffle Write Metrics", "Shuffle Read Metrics", "Input Metrics"))
            out[g]["shuffle_bytes"] += write.get("Shuffle Bytes Written", 0)
            out[g]["rows"] += write.get("Shuffle Records Written", 0) + read.get("Total Records Read", 0) + scan.get("Records Read", 0)
            out[g]["cpu_s"] += m.get("Executor CPU Time", 0) / 1e9
    return dict(out)


def shuffle_bytes(log: str) -> dict[str, int]:
    """Shuffle bytes written by job group."""
    return {k: int(v["shuffle_bytes"]) for k, v in moved(log).items()}


def scan_rate(spark: SparkSession, rows: int = 1 << 23) -> float:
    """Bytes a second of adding up a written column of longs: the peak that rates are compared with."""
    from ..session import cut, discard

    table = cut(spark.range(rows).select(F.xxhash64("id").alias("x")))  # does not compress
    seconds = trials(lambda: table.agg(F.bit_xor("x")), 2)
    discard(table)
    return rows * 8 / seconds


def live_exchanges(df: DataFrame) -> int:
    """Exchanges in a frame's plan that really run: those of an adaptive plan's text, reused ones left out."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"(?<!Reused)(?<!Broadcast)Exchange (?:hash|range|Single)", text))
