"""Benchmark decontamination by a prefix-filtered set join [native].

Items are cut into windows of ``window`` consecutive words, an item of fewer words is
one window. A window is a list of shingles (two neighbouring words each; a lone word
is a shingle by itself). Texts are scanned once for shingles of any item. Over what is
found the shingles are ordered by rarity. As a window must be contained whole, its
necessary prefix is one shingle, the rarest: only its finds make candidates, and a
window with a shingle that no text holds makes none. Bounds on length and position
discard candidates that would start before or end after the text. The rest are
verified: each shingle of the window has to be found at its own place.

Texts are never shuffled: what moves are finds (row hash, position, shingle hash), keyed
by the row, so neither a common passage nor a common word gathers in one task.

Edge cases: null and empty texts have no words and are clean; items without words are
never found; items that repeat, or that share windows, all count where they occur; a null
item_id is listed as the empty string; repeated rows each get the same result; an empty
table of either kind gives clean documents or an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm.common import Scratch, ascii_lower, broadcast_if_small, neighbour_pairs, only, row_hashes

#: What separates words once A-Z are lower-cased, and before that.
GAPS_LOWERED = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
GAPS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: Item shingles or windows up to this number are broadcast.
BROADCAST_ROWS = 1_000_000


def _words(text: Column) -> Column:
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), GAPS_LOWERED, -1), "")


def item_windows(items: DataFrame, window: int = 10) -> DataFrame:
    """win (hash of item and place), item (text), n_words and shingles of each window."""
    df = only(items, item_id="string", text="string").withColumn("words", _words(F.col("text")))
    df = df.where(F.size("words") > 0).withColumn("item", F.coalesce("item_id", F.lit("")))
    df = df.withColumn("start", F.explode(F.sequence(F.lit(0), F.greatest(F.size("words") - window, F.lit(0)))))
    df = df.withColumn("words", F.slice("words", F.col("start") + 1, F.lit(window)))
    lone = F.array(F.xxhash64(F.col("words")[0]))
    return df.select(
        F.xxhash64("item", "text", "start").alias("win"),
        "item",
        F.size("words").alias("length"),
        F.when(F.size("words") == 1, lone).otherwise(neighbour_pairs(F.col("words"))).alias("shingles"),
    ).dropDuplicates(["win"])


def contamination(docs: DataFrame, items: DataFrame, window: int = 10) -> DataFrame:
    """One row for each document: doc_id, n_words, n_hit, items (sorted ids that occur), contaminated.

    Also carries t1 and t2, the hashes of the row, for joins back to the input.
    """
    spark = docs.sparkSession
    work = Scratch(spark, "decontaminate")
    windows = work.save(item_windows(items, window), "windows")
    places = windows.select("win", "item", "length", F.posexplode("shingles").alias("off", "shingle"))
    known = places.select("shingle").distinct()
    size = places.agg(F.count("*").alias("rows"), F.sum((F.col("length") == 1).cast("int")).alias("lone")).first()

    src = only(docs, doc_id="bigint", text="string")
    src = src.withColumns(row_hashes(F.col("doc_id"), F.col("text")))
    low = src.select("t1", "t2", _words(F.col("text")).alias("words"))
    low = low.select("t1", "t2", "words", F.size("words").alias("n"), neighbour_pairs(F.col("words")).alias("pairs"))
    finds = low.select("t1", "t2", "n", F.posexplode("pairs").alias("pos", "shingle"))
    if size["lone"]:
        alone = low.select("t1", "t2", "n", F.posexplode(F.transform("words", lambda w: F.xxhash64(w))).alias("pos", "shingle"))
        finds = finds.unionAll(alone)
    finds = work.save(finds.join(broadcast_if_small(known, size["rows"], BROADCAST_ROWS), "shingle", "left_semi"), "finds")

    # rarity over all finds, and each window's rarest shingle
    rarity = finds.groupBy("shingle").agg(F.count("*").alias("n_found"))
    ranked = places.join(rarity, "shingle", "left").withColumn("n_found", F.coalesce("n_found", F.lit(0)))
    prefix = ranked.groupBy("win", "length").agg(F.min(F.struct("n_found", "shingle", "off")).alias("rarest"))
    prefix = prefix.where(F.col("rarest.n_found") > 0)
    prefix = work.save(prefix.select("win", "length", F.col("rarest.shingle").alias("shingle"), F.col("rarest.off").alias("off")), "prefix")

    candidates = finds.join(broadcast_if_small(prefix, size["rows"], BROADCAST_ROWS), "shingle")
    candidates = candidates.withColumn("start", F.col("pos") - F.col("off"))
    candidates = candidates.where((F.col("start") >= 0) & (F.col("start") + F.col("length") <= F.col("n")))
    candidates = candidates.select("t1", "t2", "win", "start").distinct()

    expected = candidates.join(broadcast_if_small(places, size["rows"], BROADCAST_ROWS), "win")
    expected = expected.select("t1", "t2", "win", "item", "start", "length", "shingle", (F.col("start") + F.col("off")).alias("pos"))
    met = expected.join(finds.select("t1", "t2", "pos", "shingle").distinct(), ["t1", "t2", "pos", "shingle"])
    whole = met.groupBy("t1", "t2", "win", "item", "start", "length").agg(F.count("*").alias("n_met"))
    whole = whole.where(F.col("n_met") == F.greatest(F.col("length") - 1, F.lit(1)))
    found = whole.groupBy("t1", "t2").agg(
        F.array_sort(F.collect_set(F.struct("start", (F.col("start") + F.col("length")).alias("end")))).alias("spans"),
        F.array_sort(F.collect_set("item")).alias("items"),
    )
    hit = F.aggregate(
        "spans",
        F.struct(F.lit(0).alias("end"), F.lit(0).cast("bigint").alias("n")),
        lambda s, x: F.struct(
            F.greatest(s["end"], x["end"]).alias("end"),
            (s["n"] + F.greatest(x["end"] - F.greatest(s["end"], x["start"]), F.lit(0)).cast("bigint")).alias("n"),
        ),
        lambda s: s["n"],
    )
    found = work.save(found.select("t1", "t2", hit.alias("n_hit"), "items"), "found")
    work.drop("finds", "prefix", "windows")

    n_words = F.size(F.array_remove(F.split(F.coalesce("text", F.lit("")), GAPS, -1), ""))
    out = src.select("doc_id", "t1", "t2", n_words.cast("bigint").alias("n_words")).join(found, ["t1", "t2"], "left")
    return out.select(
        "doc_id",
        "t1",
        "t2",
        "n_words",
        F.coalesce("n_hit", F.lit(0).cast("bigint")).alias("n_hit"),
        F.coalesce("items", F.array().cast("array<string>")).alias("items"),
        F.col("n_hit").isNotNull().alias("contaminated"),
    )


def drop_contaminated(docs: DataFrame, items: DataFrame, window: int = 10, max_share: float = 0.0) -> DataFrame:
    """Documents whose share of hit words is at most ``max_share``, all columns unchanged."""
    # without a share, words need not be counted, and texts are not split again
    bad = contamination(docs, items, window).where(F.col("n_hit") > max_share * F.col("n_words") if max_share > 0 else F.col("contaminated"))
    bad = bad.select("t1", "t2").distinct()
    keys = row_hashes(F.col("doc_id").cast("bigint"), F.col("text").cast("string"))
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), *[x.alias(c) for c, x in keys.items()])
    return keyed.join(bad, ["t1", "t2"], "left_anti").select("row.*")
