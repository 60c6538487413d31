"""Audits of a release: how well two neighbouring data sets can be told apart."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpcorpus.functions.noise import keyed_gaussian


def histogram_distinguisher(spark: SparkSession, votes: dict[str, int], extra: list[str], sigma: float, threshold: float, trials: int, key: str) -> DataFrame:
    """trial, world, n_fresh, shift: what an attacker sees with and without one more tuple.

    Each trial releases both worlds with its own draw. ``n_fresh`` counts released words that only
    the extra tuple has; ``shift`` is the excess of its known words over their votes, in deviations.
    """
    worlds = []
    for world in (0, 1):
        for w in sorted(set(extra)):
            n = votes.get(w, 0) + world
            if n:
                worlds.append((world, w, n, votes.get(w, 0)))
    items = spark.createDataFrame(worlds, "world int, word string, votes long, base long")
    # the extra tuple has at most N words, so the grid is trials times N
    rows = spark.range(trials).withColumnRenamed("id", "trial").crossJoin(F.broadcast(items))
    noisy = F.col("votes") + keyed_gaussian(F.concat_ws("/", F.col("trial").cast("string"), F.col("world").cast("string"), F.col("word")), key, "audit", sigma)
    rows = rows.withColumn("noisy", noisy)
    fresh = F.count_if((F.col("base") == 0) & (F.col("noisy") >= threshold))
    shift = F.sum(F.when(F.col("base") > 0, (F.col("noisy") - F.col("base")) / sigma).otherwise(0.0))
    return rows.groupBy("trial", "world").agg(fresh.alias("n_fresh"), shift.alias("shift"))


def empirical_epsilon(seen: DataFrame, delta: float, cut: float = 1.0, margin: float = 3.0) -> float:
    """Lower bound on epsilon from the attacker's hit and false-alarm rates, less sampling error."""
    hit = F.avg(((F.col("n_fresh") > 0) | (F.col("shift") > cut)).cast("double"))
    r = {x["world"]: (x["p"], x["n"]) for x in seen.groupBy("world").agg(hit.alias("p"), F.count("*").alias("n")).collect()}
    (p1, n1), (p0, n0) = r.get(1, (0.0, 1)), r.get(0, (0.0, 1))
    low = p1 - margin * math.sqrt(max(p1 * (1 - p1), 1 / n1) / n1)
    high = p0 + margin * math.sqrt(max(p0 * (1 - p0), 1 / n0) / n0)
    return math.log((low - delta) / high) if low - delta > high > 0 else 0.0
