"""Functions for SQL users, range joins, and a dry run of growth."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from dpcorpus.functions.text import build_examples, split_words
from dpcorpus.operators import entities as en
from dpcorpus.operators import histogram as hi
from dpcorpus.plans.base import query
from dpcorpus.plans.methods import GOLD, PRED, REL, VOTES, WORDS, released
from dpcorpus.sources.tables import table


class SpanWords:
    """White-space words of a text with their places; for ``LATERAL`` joins in SQL."""

    def eval(self, text: str) -> Iterator[tuple[int, str]]:
        for i, w in enumerate((text or "").split(" ")):
            yield i, w


def _word_shape(words: pd.Series) -> pd.Series:
    """x for lower case, X for upper case, d for digits, runs folded."""
    out = words.fillna("").str.replace(r"[a-z]+", "x", regex=True)
    return out.str.replace(r"[A-Z]+", "X", regex=True).str.replace(r"[0-9]+", "d", regex=True)


def _root_mean_square(v: pd.Series) -> float:
    return float((v.astype(float) ** 2).mean() ** 0.5)


def word_shape(column):
    return F.pandas_udf(_word_shape, "string")(column)


def root_mean_square(column):
    return F.pandas_udf(_root_mean_square, "double")(column)


def register(spark: SparkSession) -> None:
    spark.udtf.register("span_words", udtf(SpanWords, returnType="pos int, word string"))
    spark.udf.register("word_shape", F.pandas_udf(_word_shape, "string"))


@query("SELECT item_id, pos, word FROM (SELECT item_id, unnest(ws) AS word, CAST(unnest(range(len(ws))) AS INT) AS pos FROM (SELECT item_id, string_split(text, ' ') AS ws FROM benchmark))")
def udtf_tokens(spark, d):
    register(spark)
    table(spark, d, "benchmark").createOrReplaceTempView("benchmark_v")
    return spark.sql("SELECT item_id, t.pos, t.word FROM benchmark_v, LATERAL span_words(text) AS t")


@query("SELECT p_partkey, regexp_replace(regexp_replace(regexp_replace(p_name, '[a-z]+', 'x', 'g'), '[A-Z]+', 'X', 'g'), '[0-9]+', 'd', 'g') AS shape FROM part")
def udf_scalar(spark, d):
    return table(spark, d, "part").select("p_partkey", word_shape("p_name").alias("shape"))


@query("SELECT event_type, round(sqrt(avg(value * value)), 6) AS rms FROM events GROUP BY event_type")
def udaf_grouped(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(root_mean_square("value").alias("rms")).select("event_type", F.round("rms", 6).alias("rms"))


@query("SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_totalprice > 1000 GROUP BY o_orderpriority")
def sql_pipe(spark, d):
    table(spark, d, "orders").createOrReplaceTempView("orders_p")
    return spark.sql("FROM orders_p |> WHERE o_totalprice > :least |> AGGREGATE count(*) AS n GROUP BY o_orderpriority", args={"least": 1000})


@query(f'WITH {GOLD}, {PRED} SELECT g.doc_id, g.start AS gold_start, p.start AS pred_start FROM gold g JOIN pred p ON g.doc_id = p.doc_id AND g.start < p."end" AND p.start < g."end"')
def join_range_spans(spark, d):
    docs = table(spark, d, "documents")
    g, p = en.spans(docs).alias("g"), en.spans(docs, en.WEAK_RULES).alias("p")
    over = (F.col("g.doc_id") == F.col("p.doc_id")) & (F.col("g.start") < F.col("p.end")) & (F.col("p.start") < F.col("g.end"))
    return g.join(p, over).select("g.doc_id", F.col("g.start").alias("gold_start"), F.col("p.start").alias("pred_start"))


@query(f"""WITH {VOTES} SELECT k, k * (SELECT count(*) FROM ex) AS n_tuples, count(*) AS n_words, CAST(sum(votes) * k AS BIGINT) AS n_votes FROM votes, (VALUES (1), (4)) t(k) GROUP BY k""")
def scale_dry_run(spark, d):
    """Documents replicated with fresh ids: votes grow in proportion, the histogram's rows do not."""
    docs = table(spark, d, "documents").select("doc_id", "text")
    out = None
    for k in (1, 4):
        many = docs.crossJoin(spark.range(k)).select((F.col("doc_id") * k + F.col("id")).alias("doc_id"), "text")
        ex = build_examples(many)
        n = ex.agg(F.count("*").alias("n_tuples"))
        row = hi.sum_votes(ex).agg(F.count("*").alias("n_words"), F.sum("votes").alias("n_votes"))
        one = n.crossJoin(F.broadcast(row)).select(F.lit(k).alias("k"), "n_tuples", "n_words", "n_votes")
        out = one if out is None else out.unionAll(one)
    return out


@query(f"SELECT lang, word, n FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS r FROM (SELECT lang, word, count(*) AS n FROM (SELECT lang, unnest({WORDS}) AS word FROM documents) GROUP BY ALL)) WHERE r <= 10")
def top_words_by_lang(spark, d):
    """Top-k with sums first: the window sees a row for each word, and keeps ten by a group limit."""
    from pyspark.sql import Window

    n = table(spark, d, "documents").select("lang", F.explode(split_words(F.col("text"))).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))
    w = Window.partitionBy("lang").orderBy(F.desc("n"), "word")
    return n.withColumn("r", F.row_number().over(w)).where("r <= 10").drop("r")


@query(f"""WITH {REL} SELECT word, round(noisy, 6) AS noisy, round(sum(noisy) OVER (ORDER BY noisy DESC, word ROWS UNBOUNDED PRECEDING) / sum(noisy) OVER (), 6) AS share FROM rel""")
def win_cumulative_share(spark, d):
    """Share of the released mass that the top words cover; one window over a release, which is small."""
    from pyspark.sql import Window

    rel = released(spark, d)
    w = Window.orderBy(F.desc("noisy"), "word").rowsBetween(Window.unboundedPreceding, 0)
    total = F.broadcast(rel.agg(F.sum("noisy").alias("total")))
    return rel.crossJoin(total).select("word", F.round("noisy", 6).alias("noisy"), F.round(F.sum("noisy").over(w) / F.col("total"), 6).alias("share"))


@query("SELECT o_orderpriority, string_agg(DISTINCT o_orderstatus, ',' ORDER BY o_orderstatus) AS statuses, mode(o_orderstatus) AS usual, median(o_totalprice) AS middle FROM orders GROUP BY o_orderpriority")
def agg_listagg_mode(spark, d):
    table(spark, d, "orders").createOrReplaceTempView("orders_l")
    return spark.sql("SELECT o_orderpriority, listagg(DISTINCT o_orderstatus, ',') WITHIN GROUP (ORDER BY o_orderstatus) AS statuses, mode(o_orderstatus) AS usual, median(o_totalprice) AS middle FROM orders_l GROUP BY o_orderpriority")


@query()
def agg_sketches(spark, d):
    """Estimates from sketches: distinct words, a word's count, a middle length. For exploration, never in a release."""
    w = table(spark, d, "documents").select(F.explode(split_words(F.col("text"))).alias("word"))
    out = w.agg(F.hll_sketch_estimate(F.hll_sketch_agg("word")).alias("n_distinct"), F.percentile_approx(F.length("word"), 0.5).alias("middle_length"), F.expr("approx_top_k(word, 5)").alias("top"))
    return out.select("n_distinct", "middle_length", F.col("top.item").alias("top_words"))


class TypeTotals:
    """Rows and sum of values of each partition of a table argument."""

    def __init__(self):
        self.kind, self.n, self.total = None, 0, 0.0

    def eval(self, row) -> None:
        self.kind, self.n, self.total = row["event_type"], self.n + 1, self.total + row["value"]

    def terminate(self) -> Iterator[tuple[str, int, float]]:
        if self.n:
            yield self.kind, self.n, round(self.total, 4)


@query("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY event_type")
def udtf_table_argument(spark, d):
    spark.udtf.register("type_totals", udtf(TypeTotals, returnType="event_type string, n bigint, total double"))
    table(spark, d, "events").select("event_type", "value").createOrReplaceTempView("events_t")
    return spark.sql("SELECT event_type, n, total FROM type_totals(TABLE(events_t) PARTITION BY event_type)")


def _beside(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
    key = (left if len(left) else right)["nation"].iloc[0]
    return pd.DataFrame({"nation": [key], "n_customers": [len(left)], "n_suppliers": [len(right)]})


@query("""SELECT coalesce(c_nationkey, s_nationkey) AS nation, coalesce(c.n, 0) AS n_customers, coalesce(s.n, 0) AS n_suppliers
FROM (SELECT c_nationkey, count(*) AS n FROM customer GROUP BY 1) c FULL JOIN (SELECT s_nationkey, count(*) AS n FROM supplier GROUP BY 1) s ON c_nationkey = s_nationkey""")
def cogrouped_counts(spark, d):
    """Two groups of one key side by side; a nation's rows have to fit a task, so the counts alone would be sums."""
    c = table(spark, d, "customer").select(F.col("c_nationkey").cast("bigint").alias("nation"))
    s = table(spark, d, "supplier").select(F.col("s_nationkey").cast("bigint").alias("nation"))
    return c.groupBy("nation").cogroup(s.groupBy("nation")).applyInPandas(_beside, "nation bigint, n_customers bigint, n_suppliers bigint")


@query()
def sample_functions(spark, d):
    """Engine sampling, for exploration: a share, a share by language, and a split. Draws depend on partitions, so releases use keyed ones."""
    docs = table(spark, d, "documents").select("doc_id", "lang")
    train, test = docs.randomSplit([0.6, 0.4], 7)
    parts = {"sample": docs.sample(0.2, 7), "by_lang": docs.sampleBy("lang", {"en": 0.1, "fr": 0.5}, 7), "train": train, "test": test}
    out = None
    for name, df in parts.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("how"), "n")
        out = one if out is None else out.unionAll(one)
    return out


@query()
def doc_quality_f1(spark: SparkSession, d: str) -> DataFrame:
    """A second task: quality and toxicity of documents from hashed words, fitted on one split and scored on the other."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import HashingTF

    out = None
    base = en.fixed_split(table(spark, d, "documents").join(table(spark, d, "labels").select("doc_id", "quality", "toxic"), "doc_id"), 0.592, "quality")
    base = HashingTF(inputCol="words", outputCol="features", numFeatures=1 << 12, binary=True).transform(base.withColumn("words", split_words(F.col("text"))))
    for label in ("quality", "toxic"):
        df = base.select("split", "features", F.col(label).cast("double").alias("label")).where("label IS NOT NULL")
        model = LogisticRegression(maxIter=8, regParam=0.01).fit(df.where("split = 'train'"))
        p = model.transform(df.where("split = 'test'"))
        tp, fp, fn = (F.count_if(F.expr(e)) for e in ("prediction = 1 AND label = 1", "prediction = 1 AND label = 0", "prediction = 0 AND label = 1"))
        one = p.agg(tp.alias("tp"), fp.alias("fp"), fn.alias("fn")).select(F.lit(label).alias("label"), "tp", "fp", "fn", F.try_divide(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")).alias("f1"))
        out = one if out is None else out.unionAll(one)
    return out
