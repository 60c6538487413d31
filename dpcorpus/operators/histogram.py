"""Private word histograms: contributions, votes, noise on observed words, suppression.

The plan has one shuffle: votes are summed per task first, so frequent words cost a row
per task. Noise and threshold sit in the stage that ends the sum.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dpcorpus.functions import noise as noises
from dpcorpus.functions.noise import keyed_integer as keyed
from dpcorpus.privacy import calibration as cal
from dpcorpus.privacy import ledger as ledgers


@dataclass(frozen=True)
class Contribution:
    """How a tuple votes: rows of (word, weight), and the bounds that hold for them."""

    kind: str
    l2_bound: float
    linf_bound: float


def contribution(kind: str = "presence", tuple_words: int = 256, l2_bound: float | None = None, linf_bound: float | None = None) -> Contribution:
    root = math.sqrt(tuple_words)
    if kind == "presence":
        return Contribution(kind, root, 1.0)
    if kind == "count":  # unbounded but for the tuple's length: for plain histograms
        return Contribution(kind, float(tuple_words), float(tuple_words))
    if kind == "count_clipped":
        return Contribution(kind, l2_bound or root, linf_bound or 3.0)
    if kind == "unit_l2":
        return Contribution(kind, 1.0, 1.0)
    if kind == "log_count":
        return Contribution(kind, l2_bound or root, linf_bound or math.log1p(tuple_words))
    raise ValueError(f"unknown contribution {kind!r}")


def weighted(examples: DataFrame, how: Contribution) -> DataFrame:
    """example_id, word, weight: each tuple's vote vector, within the bounds.

    What a tuple needs once (its distinct words, its scale) is a column, and the scale is
    applied after the words are rows, so no lambda computes it again.
    """
    df = examples.select("example_id", F.sort_array("words").alias("s"))
    df = df.select("example_id", "s", F.array_distinct("s").alias("d"))
    if how.kind == "presence":
        return df.select("example_id", F.explode("d").alias("word"), F.lit(1.0).alias("weight"))
    if how.kind == "unit_l2":
        return df.select("example_id", (1 / F.sqrt(F.size("d"))).alias("weight"), F.explode("d").alias("word")).select("example_id", "word", "weight")
    # in sorted order a word starts where its neighbour differs, and its count is the distance to the next start
    places = F.when(F.size("s") > 0, F.sequence(F.lit(0), F.size("s") - 1)).otherwise(F.array().cast("array<int>"))
    df = df.select("example_id", "s", "d", places.alias("places"))
    df = df.select("example_id", "d", F.size("s").alias("n"), F.filter("places", lambda i: (i == 0) | (F.get("s", i) != F.get("s", i - 1))).alias("at"))
    after = F.concat(F.slice("at", F.lit(2), F.size("at")), F.array(F.col("n")))
    counts = F.zip_with("at", after, lambda a, b: (b - a).cast("double"))
    if how.kind == "log_count":
        counts = F.transform(counts, lambda c: F.log1p(c))
    if how.kind != "count":
        counts = F.transform(counts, lambda c: F.least(c, F.lit(how.linf_bound)))
    df = df.where(F.size("d") > 0).select("example_id", "d", counts.alias("c"))
    scale = F.lit(1.0)
    if how.kind != "count":
        norm = F.sqrt(F.aggregate("c", F.lit(0.0), lambda s, x: s + x * x))
        scale = F.least(F.lit(1.0), how.l2_bound / norm)
    rows = df.select("example_id", scale.alias("scale"), F.inline(F.arrays_zip(F.col("d").alias("word"), F.col("c").alias("weight"))))
    return rows.select("example_id", "word", (F.col("weight") * F.col("scale")).alias("weight"))


def capped(examples: DataFrame, cap: int, key: str, mac: str = "sha256") -> DataFrame:
    """The examples with at most ``cap`` distinct words each, chosen by a keyed hash inside the row."""
    order = F.transform(F.array_distinct("words"), lambda w: F.struct(keyed(key, "cap", F.col("example_id"), w, mac=mac).alias("o"), w.alias("w")))
    return examples.select("example_id", F.slice(F.array_sort(order), 1, cap).alias("c")).select("example_id", F.col("c.w").alias("words"))


def sum_votes(examples: DataFrame, how: Contribution | str = "presence") -> DataFrame:
    """word, votes over all tuples."""
    how = contribution(how) if isinstance(how, str) else how
    if how.kind in ("presence", "count"):
        words = F.array_distinct("words") if how.kind == "presence" else F.col("words")
        return examples.select(F.explode(words).alias("word")).groupBy("word").agg(F.count("*").alias("votes"))
    return weighted(examples, how).groupBy("word").agg(F.sum("weight").alias("votes"))


def validate_contribution(examples: DataFrame, votes: DataFrame, how: Contribution, slack: float = 1e-9) -> DataFrame:
    """example_ids whose votes (example_id, word, weight) leave the tuple's words or the bounds."""
    words = examples.select("example_id", F.explode(F.array_distinct("words")).alias("word"), F.lit(True).alias("inside"))
    checked = votes.join(words, ["example_id", "word"], "left")
    sums = checked.groupBy("example_id").agg(
        F.sum(F.col("weight") * F.col("weight")).alias("l2"), F.max(F.abs("weight")).alias("linf"), F.count_if(F.col("inside").isNull()).alias("outside")
    )
    return sums.where((F.col("outside") > 0) | (F.col("l2") > how.l2_bound**2 + slack) | (F.col("linf") > how.linf_bound + slack)).select("example_id")


def add_noise(votes: DataFrame, key: str, release_id: str, sigma: float, noise: str = "keyed", mac: str = "sha256", seed: int | None = None) -> DataFrame:
    """word, noisy: noise on the words that occur, one draw each.

    ``randn`` draws anew at each evaluation: write the result before any second use.
    """
    if noise == "keyed":
        z = noises.keyed_gaussian(F.col("word"), key, release_id, sigma, mac)
    elif noise == "laplace":
        z = noises.keyed_laplace(F.col("word"), key, release_id, sigma, mac)
    elif noise == "discrete":
        z = noises.discrete_gaussian(key, release_id, sigma)(F.col("word"))
    elif noise == "randn":
        z = F.randn(seed) * sigma
    else:
        raise ValueError(f"unknown noise {noise!r}")
    return votes.select("word", (F.col("votes") + z).cast("double").alias("noisy"))


def suppress(noisy: DataFrame, threshold: float) -> DataFrame:
    return noisy.where(F.col("noisy") >= F.lit(float(threshold)))


def plain_histogram(examples: DataFrame, how: Contribution | str = "count") -> DataFrame:
    """Exact votes, without privacy: the baseline."""
    return sum_votes(examples, how)


@dataclass(frozen=True)
class Release:
    df: DataFrame
    epsilon: float
    delta: float
    threshold: float
    sigma: float
    release_id: str


def release_histogram(
    examples: DataFrame,
    *,
    sigma: float,
    delta: float,
    release_id: str,
    key: str | None = None,
    path: str | None = None,
    ledger: str | None = None,
    tuple_words: int = 256,
    how: Contribution | None = None,
    mechanism: str = "gaussian",
    epsilon: float | None = None,
    calibration: str = "general",
    threshold_rule: str = "gaussian",
    noise: str = "keyed",
    mac: str = "sha256",
    allow_large_epsilon: bool = False,
    cap: int = 32,
) -> Release:
    """The whole release: bounded votes, sum, noise, threshold, one write and one charge.

    With ``path`` the result is written once and read from there; a path that exists is
    refused, as a second release under one id would share its noise. ``mechanism`` may also be one of two
    earlier ways to release histograms, for ``epsilon``: ``stability`` adds Laplace noise to all presence votes and
    keeps what passes a threshold; ``laplace_threshold`` lets a tuple vote for ``cap`` words only, spends half of
    epsilon on which words pass, and the other half on a fresh draw for the counts that it shows.
    """
    spark, key = examples.sparkSession, key or noises.new_key()
    how = how or contribution("presence", tuple_words)
    if mechanism == "gaussian":
        if calibration == "corollary":
            if how.kind != "presence":
                raise ValueError("the tighter bound is for presence votes")
            g = cal.presence_bound(sigma, delta, tuple_words, threshold_rule, allow_large_epsilon=allow_large_epsilon)
        else:
            g = cal.general_bound(sigma, delta, how.l2_bound, how.linf_bound, tuple_words, threshold_rule, allow_large_epsilon=allow_large_epsilon)
        eps, threshold, scale = g.epsilon, g.threshold, sigma
    elif mechanism in ("laplace_threshold", "stability"):
        if epsilon is None:
            raise ValueError("this mechanism is calibrated by epsilon")
        if mechanism == "laplace_threshold":
            examples = capped(examples, cap, key, mac)
            scale, threshold = cal.laplace_bound(epsilon / 2, delta, cap)
        else:
            scale, threshold = cal.laplace_bound(epsilon, delta, tuple_words, how.linf_bound)
        eps, noise = epsilon, "laplace"
    else:
        raise ValueError(f"unknown mechanism {mechanism!r}")
    if mechanism == "laplace_threshold":
        drawn = lambda what: F.col("votes") + noises.keyed_laplace(F.col("word"), key, f"{release_id}/{what}", scale, mac)
        out = sum_votes(examples, how).where(drawn("choice") >= F.lit(threshold)).select("word", drawn("count").cast("double").alias("noisy"))
    else:
        out = suppress(add_noise(sum_votes(examples, how), key, release_id, scale, noise, mac), threshold)
    if path is not None:
        out.write.mode("errorifexists").parquet(path)
        out = spark.read.parquet(path)
    elif noise == "randn":
        raise ValueError("noise that is drawn at each evaluation needs a path to be written to")
    if ledger is not None:
        ledgers.charge(spark, ledger, release_id, "vocabulary", eps, delta)
    return Release(out, eps, delta, threshold, scale, release_id)


def histogram_error(exact: DataFrame, release: DataFrame, top: int = 100) -> DataFrame:
    """One row: error on released words, how many survive, and the overlap of the top words."""
    both = exact.join(release, "word", "left")
    gap = F.col("noisy") - F.col("votes")
    sums = both.agg(
        F.count("*").alias("n_words"),
        F.count("noisy").alias("n_released"),
        F.sum(F.abs(gap)).alias("l1"),
        F.sqrt(F.sum(gap * gap)).alias("l2"),
        F.max(F.abs(gap)).alias("largest"),
    )
    best = exact.orderBy(F.desc("votes"), "word").limit(top).select("word")
    kept = release.orderBy(F.desc("noisy"), "word").limit(top).select("word")
    shared = best.join(kept, "word").agg(F.count("*").alias("n_top_shared"))
    return sums.crossJoin(F.broadcast(shared))
