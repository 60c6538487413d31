"""Connected components by alternating large-star and small-star rounds.

Each round is two joins on hashed keys and a ``distinct``; what a round makes is
written to the shared folder, so lineage stays short. Stars, as leader checks make
them, settle in two rounds; chains take a number of rounds in the order of the square of the
logarithm of their length.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm.common import Scratch


def _stars(edges: DataFrame) -> DataFrame:
    """One large-star and one small-star step over edges (u, v) with u > v."""
    both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    large = both.join(least, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
    least = large.groupBy("u").agg(F.min("v").alias("m"))
    small = large.join(least, "u")
    moved = small.where(F.col("v") != F.col("m")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionAll(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame, work: Scratch, name: str = "components", max_rounds: int = 60) -> DataFrame:
    """(node, root) for each node of an edge (a, b); root is the component's least node.

    Raises if the edges have not settled after ``max_rounds``, as roots would be wrong.
    """
    now = edges.where(F.col("a") != F.col("b"))
    now = now.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    now = work.save(now, f"{name}-0")
    sums = lambda df: tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
    before = sums(now)
    r = 0
    while before[0]:
        r += 1
        if r > max_rounds:
            raise RuntimeError(f"components have not settled after {max_rounds} rounds")
        now = work.save(_stars(now), f"{name}-{r}")
        work.drop(f"{name}-{r - 1}")
        after = sums(now)
        if after == before:
            break
        before = after
    roots = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return roots.unionAll(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
