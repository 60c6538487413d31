"""Windowed counts of event streams; the same expressions run on batch and stream."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def tumbling_counts(events: DataFrame, width: str, late: str | None = None) -> DataFrame:
    if late:
        events = events.withWatermark("ts", late)
    w = events.groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n")


def sliding_counts(events: DataFrame, width: str, slide: str, late: str | None = None) -> DataFrame:
    if late:
        events = events.withWatermark("ts", late)
    w = events.groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str, late: str | None = None) -> DataFrame:
    if late:
        events = events.withWatermark("ts", late)
    w = events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("session_window.start").alias("start"), "n")


def with_static(events: DataFrame, users: DataFrame) -> DataFrame:
    """Each event with its user's row of a static table."""
    return events.join(F.broadcast(users), "user_id", "left")


def followed(first: DataFrame, then: DataFrame, within: str, late: str) -> DataFrame:
    """user_id, first_id, then_id: events of ``then`` at most ``within`` after one of ``first``, both streams; state is kept as long."""
    a = first.withWatermark("ts", late).select(F.col("user_id").alias("u"), F.col("event_id").alias("first_id"), F.col("ts").alias("a"))
    b = then.withWatermark("ts", late).select("user_id", F.col("event_id").alias("then_id"), F.col("ts").alias("b"))
    return a.join(b, F.expr(f"u = user_id AND b >= a AND b <= a + INTERVAL {within}")).select("user_id", "first_id", "then_id")


def accumulated(stream: DataFrame, passes: int, checkpoint: str, on_batch, apply):
    """Each micro-batch is one of ``passes``: ``on_batch`` turns it into a vector, and ``apply`` gets the mean of as many."""
    from dpcorpus.lm.optim import Accumulator

    held: dict = {}

    def run(batch: DataFrame, _: int) -> None:
        g = on_batch(batch)
        acc = held.setdefault("acc", Accumulator(passes, len(g)))
        mean = acc.add(g)
        if mean is not None:
            apply(mean)

    return stream.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def without_repeats(events: DataFrame, late: str) -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def user_capped(events: DataFrame, cap: int) -> DataFrame:
    """At most ``cap`` events of each user pass, over the whole stream: bounds what a user adds."""

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        used = state.get[0] if state.exists else 0
        for df in batches:
            df = df.sort_values(["ts", "event_id"]).head(max(0, cap - used))
            used += len(df)
            if len(df):
                yield df[["user_id", "event_id", "ts", "event_type"]]
        state.update((used,))

    rows = events.select("user_id", "event_id", "ts", "event_type")
    return rows.groupBy("user_id").applyInPandasWithState(run, "user_id bigint, event_id bigint, ts timestamp, event_type string", "used int", "append", GroupStateTimeout.NoTimeout)


def released_windows(counts: DataFrame, cap: int, sigma: float, threshold: float, key: str, release_id: str) -> DataFrame:
    """Noise and threshold on windowed counts of user-capped events; one draw for each (window, type)."""
    from dpcorpus.functions.noise import keyed_gaussian

    item = F.concat_ws("|", F.col("start").cast("string"), F.col("event_type"))
    noisy = F.col("n") + keyed_gaussian(item, key, release_id, sigma * cap)
    return counts.withColumn("noisy", noisy).where(F.col("noisy") >= threshold).select("start", "event_type", "noisy")


class ContinualCounter:
    """Running private count by a binary tree: each step touches a logarithmic number of noisy sums."""

    def __init__(self, steps: int, epsilon: float, seed: str):
        import math
        import random

        self.levels = max(1, math.ceil(math.log2(steps + 1)))
        self.scale, self.rng, self.t = self.levels / epsilon, random.Random(seed), 0
        self.sums, self.noisy = [0.0] * (self.levels + 1), [0.0] * (self.levels + 1)

    def add(self, value: float) -> float:
        """Takes the next count and returns the noisy total so far."""
        import math

        self.t += 1
        i = (self.t & -self.t).bit_length() - 1
        self.sums[i] = sum(self.sums[:i]) + value
        for j in range(i):
            self.sums[j] = self.noisy[j] = 0.0
        u = self.rng.random() - 0.5
        self.noisy[i] = self.sums[i] - self.scale * math.copysign(math.log1p(-2 * abs(u)), u)
        return sum(self.noisy[j] for j in range(self.levels + 1) if self.t >> j & 1)
