"""Entities by rules, their encodings, splits, and F1 measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dpcorpus.functions.noise import keyed_integer
from dpcorpus.functions.text import split_words

#: Rules in order of priority, by class. The patterns avoid what engines disagree on.
RULES = {
    "contact": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}",
    "network": r"\b[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\b",
    "identifier": r"\b(?:[0-9]{13,16}|[0-9a-f]{16,64})\b",
}
#: A weaker rule set, for predictions that miss and misname some entities.
WEAK_RULES = {"contact": r"[a-z0-9]+@[a-z0-9.]+\.[a-z]{2,}", "identifier": r"\b[0-9]{13,16}\b"}


def annotate(df: DataFrame, rules: dict[str, str] | None = None, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, label, surface, nth: matches of each rule, ``nth`` among equal surfaces of the document."""
    found = F.flatten(F.array(*[F.transform(F.regexp_extract_all(F.coalesce(F.col(text_col), F.lit("")), F.lit(p), F.lit(0)), lambda s, c=label: F.struct(F.lit(c).alias("label"), s.alias("surface"))) for label, p in (rules or RULES).items()]))
    rows = df.select(F.col(id_col).alias("doc_id"), F.inline(found))
    w = Window.partitionBy("doc_id", "label", "surface").orderBy(F.lit(1))
    return rows.withColumn("nth", F.row_number().over(w))


def spans(df: DataFrame, rules: dict[str, str] | None = None, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, start, end, label: character spans; where rules overlap the first one wins.

    The text is cut at the matches of a rule; the pieces' lengths give the places, so
    equal surfaces in one text keep their own.
    """
    text, parts = F.coalesce(F.col(text_col), F.lit("")), []
    for priority, (label, p) in enumerate((rules or RULES).items()):
        cut = df.select(F.col(id_col).alias("doc_id"), F.split(text, p, -1).alias("gaps"), F.regexp_extract_all(text, F.lit(p), F.lit(0)).alias("hits"))
        cut = cut.where(F.size("hits") > 0)
        step = F.zip_with(F.slice("gaps", F.lit(1), F.size("hits")), "hits", lambda g, h: F.struct(F.length(g).alias("g"), F.length(h).alias("h")))
        none = F.array().cast("array<struct<start:int,end:int>>")
        at = F.aggregate(step, F.struct(F.lit(0).alias("at"), none.alias("out")), lambda s, x: F.struct((s["at"] + x["g"] + x["h"]).alias("at"), F.concat(s["out"], F.array(F.struct((s["at"] + x["g"]).alias("start"), (s["at"] + x["g"] + x["h"]).alias("end")))).alias("out")))
        parts.append(cut.select("doc_id", F.inline(at["out"])).withColumn("label", F.lit(label)).withColumn("priority", F.lit(priority)))
    rows = parts[0]
    for x in parts[1:]:
        rows = rows.unionByName(x)
    better = rows.select(F.col("doc_id").alias("d"), F.col("start").alias("s"), F.col("end").alias("e"), F.col("priority").alias("q"))
    over = (F.col("doc_id") == F.col("d")) & (F.col("start") < F.col("e")) & (F.col("s") < F.col("end")) & (F.col("q") < F.col("priority"))
    return rows.join(better, over, "left_anti").drop("priority")


def to_bio(df: DataFrame, found: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, pos, word, tag for white-space words; a word inside a span is B or I of its label."""
    w = df.select(F.col(id_col).alias("doc_id"), F.posexplode(F.split(F.coalesce(F.col(text_col), F.lit("")), " ", -1)).alias("pos", "word"))
    order = Window.partitionBy("doc_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    w = w.withColumn("a", F.coalesce(F.sum(F.length("word") + 1).over(order), F.lit(0))).withColumn("b", F.col("a") + F.length("word"))
    s = found.select(F.col("doc_id").alias("d"), "start", "end", "label")
    j = w.join(s, (F.col("doc_id") == F.col("d")) & (F.col("a") < F.col("end")) & (F.col("start") < F.col("b")), "left")
    j = j.groupBy("doc_id", "pos", "word").agg(F.min(F.struct("start", "label", "a")).alias("x"))
    first = Window.partitionBy("doc_id", F.col("x.start")).orderBy("pos")
    tag = F.when(F.col("x.start").isNull(), "O").when(F.row_number().over(first) == 1, F.concat(F.lit("B-"), F.col("x.label"))).otherwise(F.concat(F.lit("I-"), F.col("x.label")))
    return j.select("doc_id", "pos", "word", tag.alias("tag"))


def from_bio(tags: DataFrame) -> DataFrame:
    """doc_id, first, last, label: word runs of one entity."""
    order = Window.partitionBy("doc_id").orderBy("pos")
    t = tags.withColumn("b", (F.substring("tag", 1, 1) == "B").cast("int"))
    t = t.withColumn("run", F.sum("b").over(order)).where("tag <> 'O'")
    return t.groupBy("doc_id", "run").agg(F.min("pos").alias("first"), F.max("pos").alias("last"), F.first(F.substring("tag", 3, 100)).alias("label")).drop("run")


def runs_of(labels: DataFrame) -> DataFrame:
    """doc_id, start, end, label: neighbouring words (doc_id, pos, label) of one label as one span of word places."""
    order = Window.partitionBy("doc_id").orderBy("pos")
    new = (F.col("pos") != F.lag("pos", 1, -2).over(order) + 1) | ~F.col("label").eqNullSafe(F.lag("label").over(order))
    t = labels.withColumn("new", new.cast("int"))
    t = t.withColumn("run", F.sum("new").over(order))
    return t.groupBy("doc_id", "run").agg(F.min("pos").alias("start"), F.max("pos").alias("end"), F.first("label").alias("label")).drop("run")


def kfold(df: DataFrame, k: int, key: str, id_col: str = "doc_id", mac: str = "sha256") -> DataFrame:
    """Adds fold from 1 to k by a keyed hash of the id: disjoint, whole, and without a sort."""
    return df.withColumn("fold", (F.pmod(keyed_integer(key, "fold", F.col(id_col), mac=mac), F.lit(k)) + 1).cast("int"))


def fixed_split(df: DataFrame, train_fraction: float, key: str, id_col: str = "doc_id", mac: str = "sha256") -> DataFrame:
    """Adds split (train or test) by a keyed hash of the id."""
    u = keyed_integer(key, "split", F.col(id_col), mac=mac) / F.lit(float(2**52))
    return df.withColumn("split", F.when(u < train_fraction, "train").otherwise("test"))


def _f1(tp: Column, n_gold: Column, n_pred: Column) -> list[Column]:
    p = F.when(n_pred > 0, tp / n_pred).otherwise(0.0)
    r = F.when(n_gold > 0, tp / n_gold).otherwise(0.0)
    f = F.when(n_gold + n_pred > 0, 2 * tp / (n_gold + n_pred)).otherwise(0.0)
    return [F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f1")]


def span_f1(gold: DataFrame, pred: DataFrame, match: str = "strict", by_label: bool = True) -> DataFrame:
    """tp, n_gold, n_pred, precision, recall, f1, by label or over all (micro).

    ``strict`` matches span and label, ``relaxed`` any overlap under one label (each side counted
    once), ``token`` white-space positions: there, both sides are (doc_id, pos, label).
    """
    keys = {"strict": ["doc_id", "start", "end", "label"], "token": ["doc_id", "pos", "label"]}
    by = ["label"] if by_label else []
    if match == "relaxed":
        g, p = gold.alias("g"), pred.alias("p")
        over = (F.col("g.doc_id") == F.col("p.doc_id")) & (F.col("g.label") == F.col("p.label")) & (F.col("g.start") < F.col("p.end")) & (F.col("p.start") < F.col("g.end"))
        hits = g.join(p, over, "left_semi").select("label", F.lit(1).alias("tp"), F.lit(0).alias("g"), F.lit(0).alias("p"))
        sides = gold.select("label", F.lit(0).alias("tp"), F.lit(1).alias("g"), F.lit(0).alias("p")).unionAll(pred.select("label", F.lit(0), F.lit(0), F.lit(1)))
        rows = hits.unionAll(sides)
    else:
        k = keys[match]
        rows = gold.select(*k).withColumn("g", F.lit(1)).join(pred.select(*k).withColumn("p", F.lit(1)), k, "full")
        rows = rows.select("label", (F.coalesce("g", F.lit(0)) * F.coalesce("p", F.lit(0))).alias("tp"), F.coalesce("g", F.lit(0)).alias("g"), F.coalesce("p", F.lit(0)).alias("p"))
    sums = rows.groupBy(*by).agg(F.sum("tp").cast("bigint").alias("tp"), F.sum("g").cast("bigint").alias("n_gold"), F.sum("p").cast("bigint").alias("n_pred"))
    return sums.select(*by, "tp", "n_gold", "n_pred", *_f1(F.col("tp"), F.col("n_gold"), F.col("n_pred")))


def fold_summary(scores: DataFrame, by: list[str]) -> DataFrame:
    """Mean and spread of F1 over folds."""
    return scores.groupBy(*by).agg(F.count("*").alias("folds"), F.avg("f1").alias("mean_f1"), F.stddev_samp("f1").alias("sd_f1"))


def macro_f1(per_label: DataFrame) -> DataFrame:
    return per_label.agg(F.avg("f1").alias("f1"))


def gain(scores: DataFrame, baseline: str) -> DataFrame:
    """Difference of each model's F1 to the baseline's on the same set, in points."""
    base = scores.where(F.col("model") == baseline).select("dataset", F.col("f1").alias("base"))
    return scores.join(F.broadcast(base), "dataset").select("dataset", "model", F.round(100 * (F.col("f1") - F.col("base")), 4).alias("gain"))


def entity_totals(found: DataFrame, sets: Column) -> DataFrame:
    return found.groupBy("label", sets.alias("dataset")).agg(F.count("*").alias("n"))


def words_with_tags(df: DataFrame, rules: dict[str, str] | None = None) -> DataFrame:
    """doc_id, words, tags (arrays) for taggers."""
    t = to_bio(df, spans(df, rules))
    packed = t.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", "word", "tag"))).alias("x"))
    return packed.select("doc_id", F.col("x.word").alias("words"), F.col("x.tag").alias("tags"))


__all__ = ["RULES", "WEAK_RULES", "annotate", "entity_totals", "fixed_split", "from_bio", "gain", "fold_summary", "kfold", "macro_f1", "runs_of", "span_f1", "spans", "split_words", "to_bio", "words_with_tags"]
