"""A masked model by counts of neighbouring pairs; exact in SQL, and private by a released pair table.

The score of a word t between left and right neighbours is the logarithm of
(n(left,t)+a)(n(t,right)+a), with n from the pair table and zero on a side that is absent.
Pair presence in a tuple is a bounded contribution (at most N-1 pairs, one vote each), so a
released histogram of pairs makes the same model private.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dpcorpus.operators import histogram as h


def pair_items(examples: DataFrame) -> DataFrame:
    """example_id, words: neighbouring pairs of each tuple as items 'a b'."""
    n = F.greatest(F.size("words") - 1, F.lit(0))
    pair = F.zip_with(F.slice("words", F.lit(1), n), F.slice("words", F.lit(2), n), lambda a, b: F.concat_ws(" ", a, b))
    return examples.select("example_id", pair.alias("words"))


def hint_items(examples: DataFrame, contexts: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """``pair_items`` of the pairs that the contexts ask for: those after a left or before a right neighbour.

    Scores of the contexts need no other pair, and a pair's votes and noise don't depend on others. Contexts are tens of rows.
    """
    rows = contexts.select("left", "right").collect()
    left, right = ({r[c] for r in rows} - {None} for c in ("left", "right"))
    n = F.greatest(F.size("words") - 1, F.lit(0))
    pairs = F.zip_with(F.slice("words", F.lit(1), n), F.slice("words", F.lit(2), n), lambda a, b: F.when(a.isin(left) | b.isin(right), F.concat_ws(" ", a, b)))
    return examples.select("example_id", *keep, F.array_distinct(F.array_compact(pairs)).alias("words"))


def _split(pairs: DataFrame, value: str) -> DataFrame:
    return pairs.select(F.substring_index("word", " ", 1).alias("a"), F.substring_index("word", " ", -1).alias("b"), F.greatest(F.col(value), F.lit(0)).cast("double").alias("n"))


class CountMaskedLM:
    """Pair table (a, b, n) with add-alpha smoothing."""

    def __init__(self, pairs: DataFrame, vocab: DataFrame, alpha: float = 0.1):
        self.pairs, self.vocab, self.alpha = pairs, vocab, alpha

    @classmethod
    def fit(cls, examples: DataFrame, vocab: DataFrame, alpha: float = 0.1) -> CountMaskedLM:
        return cls.fit_items(pair_items(examples), vocab, alpha)

    @classmethod
    def fit_items(cls, items: DataFrame, vocab: DataFrame, alpha: float = 0.1) -> CountMaskedLM:
        return cls(_split(h.sum_votes(items, "presence"), "votes"), vocab, alpha)

    @classmethod
    def fit_private(cls, examples: DataFrame, vocab: DataFrame, sigma: float, delta: float, key: str, release_id: str, tuple_words: int = 256, alpha: float = 0.1, mac: str = "sha256", allow_large_epsilon: bool = True) -> tuple[CountMaskedLM, h.Release]:
        return cls.fit_private_items(pair_items(examples), vocab, sigma, delta, key, release_id, tuple_words, alpha, mac, allow_large_epsilon)

    @classmethod
    def fit_private_items(cls, items: DataFrame, vocab: DataFrame, sigma: float, delta: float, key: str, release_id: str, tuple_words: int = 256, alpha: float = 0.1, mac: str = "sha256", allow_large_epsilon: bool = True) -> tuple[CountMaskedLM, h.Release]:
        how = h.Contribution("presence", math.sqrt(tuple_words - 1), 1.0)
        out = h.release_histogram(items, sigma=sigma, delta=delta, release_id=release_id, key=key, tuple_words=tuple_words - 1, how=how, mac=mac, allow_large_epsilon=allow_large_epsilon)
        return cls(_split(out.df, "noisy"), vocab, alpha), out

    def scores(self, contexts: DataFrame) -> DataFrame:
        """context, piece, score for each context (context, left, right; either may be null).

        Only words seen beside a neighbour get rows: all others share one score, which
        ``ranks`` adds without building it.
        """
        by_left = contexts.where("left IS NOT NULL").join(self.pairs.withColumnRenamed("n", "nl"), F.col("left") == F.col("a")).select("context", F.col("b").alias("piece"), "nl", F.lit(0.0).alias("nr"))
        by_right = contexts.where("right IS NOT NULL").join(self.pairs.withColumnRenamed("n", "nr"), F.col("right") == F.col("b")).select("context", F.col("a").alias("piece"), F.lit(0.0).alias("nl"), "nr")
        seen = by_left.unionByName(by_right).groupBy("context", "piece").agg(F.sum("nl").alias("nl"), F.sum("nr").alias("nr"))
        seen = seen.join(self.vocab.select(F.col("word").alias("piece")), "piece", "left_semi")
        return seen.select("context", "piece", F.round(F.log((F.col("nl") + self.alpha) * (F.col("nr") + self.alpha)), 9).alias("score"))

    def ranks(self, contexts: DataFrame, vocab_size: int, ties: str = "mid") -> DataFrame:
        """context, secret_rank of each context's ``secret``; unseen words tie below all seen ones."""
        scores = self.scores(contexts).withColumnRenamed("context", "c")
        mine = contexts.join(scores, (F.col("context") == F.col("c")) & (F.col("secret") == F.col("piece")), "left").select("context", F.col("score").alias("own"))
        floor = round(2 * math.log(self.alpha), 9)
        own = F.coalesce("own", F.lit(floor))
        joined = mine.join(scores, F.col("context") == F.col("c"), "left")
        n = joined.groupBy("context").agg(F.first(own).alias("own"), F.count("c").alias("seen"), F.count_if(F.col("score") > own).alias("above"), F.count_if(F.col("score") == own).alias("same"))
        unseen = F.lit(vocab_size) - F.col("seen")
        same = F.col("same") + F.when(F.col("own") <= floor, unseen).otherwise(0)
        low = F.col("above") + 1
        rank = {"min": low, "max": low + F.greatest(same - 1, F.lit(0)), "mid": low + F.greatest(same - 1, F.lit(0)) / 2}[ties]
        return n.select("context", rank.cast("double").alias("secret_rank"))


def contexts_of(canaries: DataFrame) -> DataFrame:
    """context (canary_id), left, right, secret: the hints beside each secret.

    With the secret masked in its own training examples, its neighbours are always the
    canary's hints, so equal contexts are scored once.
    """
    s = F.col("secret_pos")
    left = F.when(s > 0, F.col("pieces")[s - 1])
    right = F.when(s + 1 < F.size("pieces"), F.col("pieces")[s + 1])
    return canaries.select(F.col("canary_id").alias("context"), left.alias("left"), right.alias("right"), F.col("pieces")[s].alias("secret"))


def window_ranks(scores: DataFrame) -> DataFrame:
    """Ranks of all scored pieces of a context, for reports."""
    return scores.withColumn("rank", F.rank().over(Window.partitionBy("context").orderBy(F.desc("score"))))
