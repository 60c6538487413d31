"""Quality rules with host-level verdicts [native].

Each document is measured by simple counts; a rule is a bound on one of them. Rule
failures are summed by host (the ``source`` column). A host's failure rate is shrunk
by a beta prior fitted to all hosts by the method of moments. A host is rejected, and its documents
go, whatever their own counts, if it fails clearly more often than hosts at large: the
lower end of its rate's posterior (mean less ``host_deviations`` standard deviations) lies over the rate whose odds are
``host_odds`` times the prior mean's. So a host of few documents needs more failures than
one of many, and where all hosts fail alike none is rejected. Only the base rules drop a document by itself;
failures of the others (word length, symbols, repeated lines) count against its host alone.

Everything is decided inside a row but for the sums by host, which are pre-aggregated
before the shuffle, so a host with a third of all rows costs no more than another.

Edge cases: a null or empty text has no words, so all counts are 0 and the base rules
fail; a null host is a host of its own; repeated rows count each; an empty table gives
an empty result; columns beyond doc_id, text and source are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm.common import BLANKS, Scratch, only

SYMBOLS = "#*$%&|<>"


@dataclass(frozen=True)
class Rules:
    """Bounds of the document rules and of the host verdict."""

    min_words: int = 50
    max_repeat_percent: int = 50
    min_mean_word: float = 2.0
    max_mean_word: float = 20.0
    max_symbol_ratio: float = 0.1
    max_dup_line_ratio: float = 0.5
    #: A host is rejected if its rate is over the one with so many times the prior mean's odds,
    host_odds: float = 3.0
    #: by so many standard deviations of its posterior.
    host_deviations: float = 2.5


def words_of(text: Column) -> Column:
    """Maximal runs without ASCII white space; an empty array for no words."""
    return F.array_remove(F.split(text, r"[\x20\x09-\x0D]+", -1), "")


def measure(docs: DataFrame) -> DataFrame:
    """doc_id, source and the counts: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words.

    n_repeat_words counts the words in three-word windows that the text holds twice or
    more. Equal windows are neighbours once their hashes are sorted with their positions;
    each such position covers its own word and the next two. Arrays that several
    expressions use are columns of their own, so that each is built once; the sort runs
    only for texts in which some window repeats.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    df = only(docs, doc_id="bigint", source="string", text="string")
    df = df.withColumns(
        {
            "words": words_of(text),
            "lines": F.filter(F.split(text, "\n", -1), lambda x: F.trim(x, F.lit(BLANKS)) != ""),
            "word_chars": F.char_length(F.translate(text, BLANKS, "")).cast("bigint"),
            "n_symbols": (F.char_length(text) - F.char_length(F.translate(text, SYMBOLS, ""))).cast("bigint"),
        }
    )
    df = df.withColumns(
        {
            "n_words": F.size("words").cast("bigint"),
            "n_dup_lines": (F.size("lines") - F.size(F.array_distinct("lines"))).cast("bigint"),
            "keys": F.transform(
                F.slice("words", F.lit(1), F.greatest(F.size("words") - 2, F.lit(0))),
                lambda w, i: F.xxhash64(w, F.col("words")[i + 1], F.col("words")[i + 2]),
            ),
        }
    ).drop("words", "lines", "text")
    repeats = F.size(F.array_distinct("keys")) < F.size("keys")
    df = df.withColumn(
        "placed",
        F.when(repeats, F.array_sort(F.transform("keys", lambda k, i: F.struct(k.alias("k"), i.alias("i"))))),
    ).drop("keys")
    placed = F.col("placed")
    df = df.withColumn(
        "at",
        F.array_sort(
            F.transform(
                F.filter(
                    F.transform(
                        placed,
                        lambda x, j: F.struct(
                            x["i"].alias("i"),
                            ((F.get(placed, j - 1)["k"].eqNullSafe(x["k"])) | (F.get(placed, j + 1)["k"].eqNullSafe(x["k"]))).alias("hit"),
                        ),
                    ),
                    lambda x: x["hit"],
                ),
                lambda x: x["i"],
            )
        ),
    ).drop("placed")
    covered = F.aggregate(
        "at",
        F.struct(F.lit(-3).alias("last"), F.lit(0).cast("bigint").alias("n")),
        lambda s, i: F.struct(i.alias("last"), (s["n"] + F.least(F.lit(3), i - s["last"]).cast("bigint")).alias("n")),
        lambda s: s["n"],
    )
    return df.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0).cast("bigint"))).drop("at")


def rule_failures(rules: Rules) -> dict[str, Column]:
    """The document rules, each true where it fails; the first two are the base rules."""
    words, chars = F.col("n_words"), F.col("word_chars")
    return {
        "few_words": words < rules.min_words,
        "repetitive": 100 * F.col("n_repeat_words") > rules.max_repeat_percent * words,
        "word_length": (words > 0) & ((chars < rules.min_mean_word * words) | (chars > rules.max_mean_word * words)),
        "symbols": F.col("n_symbols") > rules.max_symbol_ratio * words,
        "dup_lines": F.col("n_dup_lines") > rules.max_dup_line_ratio * words,
    }


def beta_prior(hosts: DataFrame) -> tuple[float, float]:
    """(a, b) of the beta prior by the method of moments; ``hosts`` has n_docs and n_failed.

    One row of sums comes to the driver. What the hosts' rates vary beyond their
    sampling error is the prior's variance; with none, the prior is as strong as all
    rows together.
    """
    n, f = F.col("n_docs").cast("double"), F.col("n_failed").cast("double")
    row = hosts.agg(F.sum(n).alias("n"), F.sum(f).alias("f"), F.sum(f * f / n).alias("ff"), F.count("*").alias("k")).first()
    if not row["n"]:
        return 1.0, 1.0
    mean = min(max(row["f"] / row["n"], 1e-6), 1 - 1e-6)
    between = (row["ff"] - row["n"] * mean * mean) / row["n"] - mean * (1 - mean) * row["k"] / row["n"]
    strength = row["n"] if between <= 0 else mean * (1 - mean) / between - 1
    strength = min(max(strength, 1.0), max(row["n"], 1.0))
    return mean * strength, (1 - mean) * strength


def host_verdicts(measured: DataFrame, rules: Rules) -> DataFrame:
    """source, n_docs, n_failed, shrunk_rate, least_rate, rejected; ``measured`` has source and failed.

    The limit is one number for all hosts, as it follows from the prior.
    """
    hosts = measured.groupBy("source").agg(F.count("*").alias("n_docs"), F.sum(F.col("failed").cast("bigint")).alias("n_failed"))
    a, b = beta_prior(hosts)
    rate = (F.col("n_failed") + a) / (F.col("n_docs") + (a + b))
    spread = F.sqrt(rate * (1 - rate) / (F.col("n_docs") + (a + b + 1)))
    mean = a / (a + b)
    limit = rules.host_odds * mean / (1 - mean + rules.host_odds * mean)
    hosts = hosts.withColumns({"shrunk_rate": rate, "least_rate": rate - rules.host_deviations * spread})
    return hosts.withColumn("rejected", F.col("least_rate") > limit)


def apply_rules(docs: DataFrame, rules: Rules | None = None) -> DataFrame:
    """One row for each document: its counts, base_failed, failed, its host's shrunk_rate and least_rate, and kept.

    The counts are written once to the shared folder, then summed by host and joined
    with the hosts' verdicts. The hosts' table is joined without a hint: Spark
    broadcasts it while it measures under the session's threshold and else merges.
    """
    rules = rules or Rules()
    work = Scratch(docs.sparkSession, "host-rules")
    fails = rule_failures(rules)
    any_fails = F.lit(False)
    for x in fails.values():
        any_fails = any_fails | x
    measured = measure(docs).withColumns({"base_failed": fails["few_words"] | fails["repetitive"], "failed": any_fails})
    measured = work.save(measured, "measured")
    hosts = host_verdicts(measured, rules).select(F.struct("source").alias("host"), "shrunk_rate", "least_rate", "rejected")
    out = measured.withColumn("host", F.struct("source")).join(hosts, "host", "left").drop("host")
    return out.withColumn("kept", ~F.col("base_failed") & ~F.col("rejected")).drop("rejected")
