"""Windowed cubes of the event stream, and requests that arrive as a stream.

Noise is drawn when a window closes, so only append mode publishes. Tumbling windows hold disjoint
rows, so each costs the same epsilon and none adds up; in sliding windows a row is counted
width / slide times, and the noise grows by that. Late rows are dropped before noise, and an event
delivered twice counts once. Published days are those of a public calendar, with events or without.
State that decides or spends is in the folder of the stream, so a restart goes on with what is left.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from datetime import date, timedelta

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from privcube.functions.noise import GRID, Noise, laplace, on_grid
from privcube.operators.budget import DurableLedger
from privcube.operators.online import OnlineDecisions, fixed_share
from privcube.plans.schema import CubeSchema
from privcube.sources.sinks import Files, scratch

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
TYPES = ("click", "error", "purchase", "signup", "view")
LATE = "1 hour"
#: The public calendar of the given events: its first day, and how many there are.
CALENDAR = (date(2024, 1, 1), 30)
NOISY = f"day string, cell int, value {GRID}"


def event_stream(spark: SparkSession, sf_dir: str, unique: bool = True) -> DataFrame:
    """The events as a file stream with a watermark. unique: an event delivered twice counts once; else sensitivity would be two."""
    s = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", LATE)
    return s.dropDuplicatesWithinWatermark(["event_id"]) if unique else s


def _run(stream: DataFrame, what: str, mode: str = "append") -> DataFrame:
    """All that there is now, into a table in the shared folder; a restart goes on from its checkpoint."""
    return _into(stream, scratch(stream.sparkSession, what), mode)


def _into(stream: DataFrame, path: str, mode: str = "append") -> DataFrame:
    spark = stream.sparkSession
    q = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", f"{path}-log").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def _counts(stream: DataFrame, window) -> DataFrame:
    return stream.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("cnt")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "cnt")


def tumbling_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact counts of closed days, for inside use."""
    return _run(_counts(event_stream(spark, sf_dir), F.window("ts", "1 day")), "tumbling")


def sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two-day windows by day: an event is in two, so a release would need twice the noise."""
    return _run(_counts(event_stream(spark, sf_dir), F.window("ts", "2 days", "1 day")), "sliding")


def session_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, events of each closed session. Its bounds depend on the data: exact, and never published."""
    s = event_stream(spark, sf_dir).groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return _run(s.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n"), "sessions")


def windows_released(spark: SparkSession, sf_dir: str, noise: Noise, epsilon: float = 1.0, days: int = 1, path: str | None = None, calendar: tuple[date, int] = CALENDAR) -> DataFrame:
    """day, cell, value: the noisy counts by event type of every closed window of `days` days, a new one
    each day, noised once. An event is in `days` windows, so the noise is so many times wider.

    Days of the calendar up to the last closed window are published, empty ones too; others never. A
    batch is written under its id, so a repeated batch replaces itself with the same draws, and the
    budget is charged once by the stream's name in the ledger of its folder. path: the stream's folder;
    a restart over it goes on where the last run ended.
    """
    path = path or scratch(spark, "stream-release")
    width = "1 day" if days == 1 else f"{days} days"
    DurableLedger(spark, f"{path}/ledger", epsilon).spend(noise.release, epsilon, f"{days} days from {calendar[0]}, {calendar[1]}")
    files = Files(spark, path)
    every = [(calendar[0] + timedelta(k)).isoformat() for k in range(calendar[1] - days + 1)]

    def publish(batch: DataFrame, batch_id: int) -> None:
        session = batch.sparkSession
        known = batch.select(F.date_format("start", "yyyy-MM-dd").alias("d2"), "event_type", "cnt").persist()
        last = known.agg(F.max("d2")).first()[0]
        if last is not None:
            before = [f"{path}/batch={k}" for k in range(batch_id) if files.exists(f"{path}/batch={k}")]
            done = session.read.schema(NOISY).parquet(*before).agg(F.max("day")).first()[0] if before else None
            due = [(d,) for d in every if d <= last and (done is None or d > done)]
            own = session.createDataFrame(due, "day string").crossJoin(F.broadcast(session.createDataFrame(list(enumerate(TYPES)), "cell int, type string")))
            full = own.join(known, (F.col("day") == F.col("d2")) & (F.col("type") == F.col("event_type")), "left")
            drawn = on_grid(laplace(noise.uniform("day", "cell"), days / epsilon))
            noise.attach(full).select("day", "cell", (F.coalesce("cnt", F.lit(0)).cast(GRID) + drawn).cast(GRID).alias("value")).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        known.unpersist()

    stream = _counts(event_stream(spark, sf_dir), F.window("ts", width) if days == 1 else F.window("ts", width, "1 day"))
    q = stream.writeStream.foreachBatch(publish).option("checkpointLocation", f"{path}/log").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(NOISY).parquet(path + "/batch=*")


def tumbling_released(spark: SparkSession, sf_dir: str, noise: Noise, epsilon: float = 1.0, path: str | None = None) -> DataFrame:
    return windows_released(spark, sf_dir, noise, epsilon, 1, path)


def sliding_released(spark: SparkSession, sf_dir: str, noise: Noise, epsilon: float = 1.0, path: str | None = None) -> DataFrame:
    """Two-day windows by day, at twice the noise."""
    return windows_released(spark, sf_dir, noise, epsilon, 2, path)


def _asked(spark: SparkSession, sf_dir: str, d: int) -> DataFrame:
    """event_id, mask: every event asks for a cuboid."""
    return event_stream(spark, sf_dir).select("event_id", "ts", F.pmod(F.col("event_id") * 7919, F.lit(1 << d)).cast("int").alias("mask"))


REQUESTS = "batch_id long, mask int, first long, action string, spent double, variance double, source int"


def streamed_requests(spark: SparkSession, sf_dir: str, schema: CubeSchema, noise: Noise, epsilon: float = 1.0, path: str | None = None) -> DataFrame:
    """batch_id, mask, first, action, spent, variance: the requests of each micro-batch in order of
    arrival, each mask decided once. All state is in the stream's folder: what earlier batches decided,
    which a batch replays, and the ledger. A repeated batch finds its own decisions and does nothing."""
    path = path or scratch(spark, "stream-requests")
    ledger, files = DurableLedger(spark, f"{path}/ledger", epsilon), Files(spark, path)

    def handle(batch: DataFrame, batch_id: int) -> None:
        session = batch.sparkSession
        if files.exists(f"{path}/part={batch_id}/_SUCCESS"):
            return
        before = [f"{path}/part={k}" for k in range(batch_id) if files.exists(f"{path}/part={k}/_SUCCESS")]
        past = session.read.schema(REQUESTS).parquet(*before).orderBy("batch_id", "first").collect() if before else []
        state = OnlineDecisions(schema, epsilon, fixed_share(3), ledger, noise.release).replayed((r["mask"], r["action"], r["spent"], r["variance"], r["source"]) for r in past)
        rows = []
        for r in sorted(batch.groupBy("mask").agg(F.min("event_id").alias("first")).collect(), key=lambda r: r["first"]):
            action, spent, variance, source = state.decide(r["mask"])
            rows.append((batch_id, r["mask"], r["first"], action, float(spent), None if variance is None else float(variance), source))
        session.createDataFrame(rows, REQUESTS).write.mode("overwrite").parquet(f"{path}/part={batch_id}")

    q = _asked(spark, sf_dir, schema.d).select("event_id", "mask").writeStream.foreachBatch(handle).option("checkpointLocation", f"{path}/log").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(REQUESTS).parquet(path + "/part=*").drop("source")


DECIDED = "mask int, first long, action string, spent double, variance double"


def stateful_requests(spark: SparkSession, sf_dir: str, schema: CubeSchema, epsilon: float = 1.0) -> DataFrame:
    """DECIDED: the same decisions by stateful operators. One, by mask, lets the earliest request of each
    mask pass, once, into a table; so the one group that decides, in a stream over that table, gets no
    more rows than there are masks. Its state (what was decided) is Spark's, versioned with the
    stream's progress. Two queries, as a query takes one operator of this kind."""

    def earliest(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        first = min(int(p["event_id"].min()) for p in parts if len(p))
        if not state.exists:
            state.update((True,))
            yield pd.DataFrame({"event_id": [first], "mask": [key[0]]})

    def decide(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        past = json.loads(state.get[0]) if state.exists else []
        own, out = OnlineDecisions(schema, epsilon, fixed_share(3)).replayed(past), []
        for event_id, mask in sorted((int(e), int(m)) for p in parts for e, m in zip(p["event_id"], p["mask"], strict=True)):
            action, spent, variance, source = own.decide(mask)
            past.append((mask, action, spent, variance, source))
            out.append((mask, event_id, action, float(spent), variance))
        state.update((json.dumps(past),))
        yield pd.DataFrame(out, columns=["mask", "first", "action", "spent", "variance"])

    asked, path = _asked(spark, sf_dir, schema.d).select("event_id", "mask"), scratch(spark, "first-requests")
    passed = "event_id long, mask int"
    _into(asked.groupBy("mask").applyInPandasWithState(earliest, passed, "seen boolean", "append", GroupStateTimeout.NoTimeout), path)
    first = spark.readStream.schema(passed).parquet(path).withColumn("all_", F.lit(0))
    return _run(first.groupBy("all_").applyInPandasWithState(decide, DECIDED, "past string", "append", GroupStateTimeout.NoTimeout), "stateful-requests")
