"""Clipped and noised gradient sums of logistic regression, as DataFrame expressions.

Each row's gradient at given weights is clipped to ``clip_norm``, summed by coordinate (and
by logical shard or time slice), noised once per coordinate by a keyed draw, and divided by the
nominal batch. Shards are a hash of the row, never a physical partition.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dpcorpus.functions.noise import keyed_gaussian, keyed_integer


def logistic_gradients(df: DataFrame, weights: list[float] | None = None, id_col: str = "vec_id", vector: str = "embedding", target: Column | None = None) -> DataFrame:
    """id, g, norm: gradient of the logistic loss at ``weights`` (zeros if not given)."""
    target = F.when(F.col("label") == 3, 1.0).otherwise(0.0) if target is None else target
    x = F.transform(vector, lambda v: v.cast("double"))
    if weights is None or not any(weights):
        p = F.lit(0.5)
    else:
        w = F.array(*[F.lit(float(v)) for v in weights])
        dot = F.aggregate(F.zip_with(x, w, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
        p = 1 / (1 + F.exp(-dot))
    g = df.select(F.col(id_col), F.transform(x, lambda v: (p - target) * v).alias("g"))
    return g.withColumn("norm", F.sqrt(F.aggregate("g", F.lit(0.0), lambda s, v: s + v * v)))


def clip(g: Column, norm: Column, clip_norm: float) -> Column:
    return F.transform(g, lambda v: v / F.greatest(F.lit(1.0), norm / clip_norm))


def shard_of(id_: Column, shards: int, key: str = "test", tag: str = "shard", mac: str = "md5") -> Column:
    return F.pmod(keyed_integer(key, tag, id_, mac=mac), F.lit(shards)).cast("int")


def clipped_sum(gradients: DataFrame, clip_norm: float, by: list[str] | None = None) -> DataFrame:
    """pos, total (and ``by``): sums of clipped coordinates, pre-aggregated per task."""
    rows = gradients.select(*(by or []), F.posexplode(clip(F.col("g"), F.col("norm"), clip_norm)).alias("pos", "v"))
    return rows.groupBy(*(by or []), "pos").agg(F.sum("v").alias("total"))


def dp_step_central(gradients: DataFrame, clip_norm: float, sigma: float, batch: int, key: str, step: int, mac: str = "sha256") -> DataFrame:
    """pos, g: one noisy average, a single draw for each coordinate."""
    z = keyed_gaussian(F.col("pos"), key, f"step{step}", sigma * clip_norm, mac)
    return clipped_sum(gradients, clip_norm).select("pos", ((F.col("total") + z) / batch).alias("g"))


def dp_step_per_shard(gradients: DataFrame, clip_norm: float, sigma: float, shards: int, batch: int, key: str, step: int, dim: int, mac: str = "sha256") -> DataFrame:
    """pos, g: every shard clips, sums and noises its own rows; shard averages are averaged.

    Empty shards add their noise too. Equal in distribution to the central step with
    sigma times the root of the number of shards.
    """
    spark = gradients.sparkSession
    sums = clipped_sum(gradients, clip_norm, ["shard"])
    grid = spark.range(shards).select(F.col("id").cast("int").alias("shard"), F.explode(F.sequence(F.lit(0), F.lit(dim - 1))).alias("pos"))
    full = grid.join(sums, ["shard", "pos"], "left")
    z = keyed_gaussian(F.concat_ws("/", F.col("shard").cast("string"), F.col("pos").cast("string")), key, f"step{step}", sigma * clip_norm, mac)
    noisy = (F.coalesce("total", F.lit(0.0)) + z) / (batch / shards)
    return full.groupBy("pos").agg((F.sum(noisy) / shards).alias("g"))


def noise_scale(sigma: float, clip_norm: float, shards: int, batch: int) -> float:
    """Standard deviation of each coordinate of the averaged gradient."""
    return math.sqrt(shards) * sigma * clip_norm / batch
