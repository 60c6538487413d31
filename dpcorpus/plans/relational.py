"""Operator queries around the methods: each is a DataFrame plan with a SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dpcorpus.functions.text import WORD, split_words
from dpcorpus.plans.base import query
from dpcorpus.sources.scratch import written
from dpcorpus.sources.tables import table

WORDS = f"regexp_extract_all(lower(coalesce(text, '')), '{WORD}')"


@query("SELECT doc_id, lang, n_chars FROM documents WHERE lang IN ('en', 'fr') AND n_chars > 500")
def scan_filter_project(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").where(F.col("lang").isin("en", "fr") & (F.col("n_chars") > 500)).select("doc_id", "lang", "n_chars")


@query("""SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem
WHERE (l_quantity BETWEEN 10 AND 20 AND l_discount < 0.05 AND l_shipdate >= TIMESTAMP '1995-01-01') OR (NOT l_returnflag = 'N' AND l_tax > 0.07)""")
def multi_predicate(spark, d):
    x = table(spark, d, "lineitem")
    ok = F.col("l_quantity").between(10, 20) & (F.col("l_discount") < 0.05) & (F.col("l_shipdate") >= F.lit("1995-01-01").cast("timestamp"))
    return x.where(ok | (~(F.col("l_returnflag") == "N") & (F.col("l_tax") > 0.07))).select("l_orderkey", "l_linenumber", "l_quantity")


@query("""SELECT n_name, count(*) AS n_orders, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name""")
def join_broadcast(spark, d):
    # nation has 25 rows at every scale; the customer side is left to the planner
    o, c, n = (table(spark, d, t) for t in ("orders", "customer", "nation"))
    j = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return j.groupBy("n_name").agg(F.count("*").alias("n_orders"), F.round(F.sum("o_totalprice"), 2).alias("total"))


JOIN_SQL = "SELECT o_orderpriority, count(*) AS n_lines, round(sum(l_extendedprice), 2) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"


def _hinted(spark, d, hint):
    x, o = table(spark, d, "lineitem"), table(spark, d, "orders")
    j = x.join(o.hint(hint), x.l_orderkey == o.o_orderkey)
    return j.groupBy("o_orderpriority").agg(F.count("*").alias("n_lines"), F.round(F.sum("l_extendedprice"), 2).alias("total"))


@query(JOIN_SQL)
def join_sort_merge(spark, d):
    return _hinted(spark, d, "merge")


@query(JOIN_SQL)
def join_shuffle_hash(spark, d):
    return _hinted(spark, d, "shuffle_hash")


@query("SELECT c_custkey, count(o_orderkey) AS n_orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def join_left(spark, d):
    o = table(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    c = table(spark, d, "customer").select("c_custkey")
    return c.join(o, c.c_custkey == o.o_custkey, "left").select("c_custkey", F.coalesce("n", F.lit(0)).cast("bigint").alias("n_orders"))


@query("""SELECT coalesce(a.n_nationkey, b.n_nationkey) AS nation, coalesce(nc, 0) AS n_customers, coalesce(ns, 0) AS n_suppliers
FROM (SELECT c_nationkey AS n_nationkey, count(*) AS nc FROM customer GROUP BY 1) a
FULL JOIN (SELECT s_nationkey AS n_nationkey, count(*) AS ns FROM supplier GROUP BY 1) b ON a.n_nationkey = b.n_nationkey""")
def join_full(spark, d):
    c = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count("*").alias("n_customers"))
    s = table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count("*").alias("n_suppliers"))
    return c.join(s, "nation", "full").na.fill(0, ["n_customers", "n_suppliers"])


def _words(spark, d, name):
    return table(spark, d, name).select(F.explode(split_words(F.col("text"))).alias("word")).distinct()


WORD_SETS = f"b AS (SELECT DISTINCT unnest({WORDS}) AS word FROM benchmark), e AS (SELECT DISTINCT unnest({WORDS}) AS word FROM documents)"


@query(f"WITH {WORD_SETS} SELECT word FROM b WHERE word IN (SELECT word FROM e)")
def join_semi(spark, d):
    return _words(spark, d, "benchmark").join(_words(spark, d, "documents"), "word", "left_semi")


@query(f"WITH {WORD_SETS} SELECT word FROM b WHERE word NOT IN (SELECT word FROM e)")
def join_anti(spark, d):
    return _words(spark, d, "benchmark").join(_words(spark, d, "documents"), "word", "left_anti")


@query("""SELECT r_name, event_type, count(*) AS n FROM region, (SELECT DISTINCT event_type FROM events) GROUP BY ALL""")
def join_cross(spark, d):
    # both sides are small label sets
    r, e = table(spark, d, "region").select("r_name"), table(spark, d, "events").select("event_type").distinct()
    return r.crossJoin(e).groupBy("r_name", "event_type").agg(F.count("*").alias("n"))


@query("""SELECT p_partkey, p_brand FROM part p JOIN (SELECT p_brand AS b, avg(p_retailprice) AS a FROM part GROUP BY 1) x
ON p_brand = b AND p_retailprice > 1.2 * a""")
def join_theta(spark, d):
    p = table(spark, d, "part")
    a = p.groupBy(F.col("p_brand").alias("b")).agg(F.avg("p_retailprice").alias("a"))
    return p.join(a, (F.col("p_brand") == F.col("b")) & (F.col("p_retailprice") > 1.2 * F.col("a"))).select("p_partkey", "p_brand")


@query("""SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id
WHERE a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR""")
def join_interval_events(spark, d):
    e = table(spark, d, "events")
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("t0"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), "ts")
    return a.join(b, "user_id").where("ts >= t0 AND ts <= t0 + INTERVAL 1 HOUR").select("click_id", "purchase_id")


@query("""SELECT p.event_id, (SELECT v.value FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND (v.ts < p.ts OR (v.ts = p.ts AND v.event_id < p.event_id))
ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS last_view FROM events p WHERE p.event_type = 'purchase'""")
def join_asof_events(spark, d):
    e = table(spark, d, "events").where("event_type IN ('view', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("value")), ignorenulls=True).over(w)
    return e.withColumn("last_view", seen).where("event_type = 'purchase'").select("event_id", "last_view")


@query(f"""SELECT doc_id, word, n FROM (SELECT doc_id, word, n, row_number() OVER (PARTITION BY doc_id ORDER BY n DESC, word) AS r
FROM (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest({WORDS}) AS word FROM documents) GROUP BY ALL)) WHERE r <= 2""")
def join_lateral(spark, d):
    docs = table(spark, d, "documents").select("doc_id", split_words(F.col("text")).alias("ws"))
    # a lateral subquery over an array is a generator: exploding keeps the plan one shuffle
    n = docs.select("doc_id", F.explode("ws").alias("word")).groupBy("doc_id", "word").agg(F.count("*").alias("n"))
    w = Window.partitionBy("doc_id").orderBy(F.desc("n"), "word")
    return n.withColumn("r", F.row_number().over(w)).where("r <= 2").drop("r")


@query(f"""WITH w AS (SELECT {WORDS} AS w FROM documents) SELECT a, b, count(*) AS n FROM (
SELECT w[i] AS a, w[i + 1] AS b FROM (SELECT w, unnest(range(1, len(w))) AS i FROM w)) GROUP BY ALL HAVING count(*) >= 5""")
def join_self_pairs(spark, d):
    ws = table(spark, d, "documents").select(split_words(F.col("text")).alias("w")).withColumn("n", F.greatest(F.size("w") - 1, F.lit(0)))
    pair = F.arrays_zip(F.slice("w", F.lit(1), F.col("n")).alias("a"), F.slice("w", F.lit(2), F.col("n")).alias("b"))
    return ws.select(F.inline(pair)).groupBy("a", "b").agg(F.count("*").alias("n")).where("n >= 5")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 4) AS price FROM lineitem GROUP BY ALL")
def agg_partial_final(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("price"))


@query(f"SELECT doc_id, array_to_string({WORDS}, ' ') AS words FROM documents WHERE len({WORDS}) > 0")
def agg_sort_based(spark, d):
    w = table(spark, d, "documents").select("doc_id", F.posexplode(split_words(F.col("text"))).alias("i", "w"))
    return w.groupBy("doc_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "w"))), lambda x: x["w"]), " ").alias("words"))


@query("SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY event_type")
def agg_distinct(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.to_date("ts")).alias("days"))


@query("""SELECT event_type, round(stddev_samp(value), 6) AS sd, round(var_pop(value), 6) AS vp, round(corr(value, user_id), 6) AS r,
round(median(value), 6) AS med, round(quantile_cont(value, 0.9), 6) AS q90 FROM events GROUP BY event_type""")
def agg_stats(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(
        F.round(F.stddev_samp("value"), 6).alias("sd"), F.round(F.var_pop("value"), 6).alias("vp"), F.round(F.corr("value", "user_id"), 6).alias("r"),
        F.round(F.median("value"), 6).alias("med"), F.round(F.percentile("value", F.lit(0.9)), 6).alias("q90"),
    )


@query("SELECT lang, count(*) FILTER (WHERE n_chars > 1000) AS n_long, count(*) FILTER (WHERE source = 'src0') AS n_src0 FROM documents GROUP BY lang")
def agg_filter_clause(spark, d):
    return table(spark, d, "documents").groupBy("lang").agg(F.count_if(F.col("n_chars") > 1000).alias("n_long"), F.count_if(F.col("source") == "src0").alias("n_src0"))


@query("SELECT p_brand, count(*) AS n FROM part GROUP BY p_brand HAVING count(*) > 80")
def agg_having(spark, d):
    return table(spark, d, "part").groupBy("p_brand").agg(F.count("*").alias("n")).where("n > 80")


@query("SELECT source, arg_max(doc_id, (n_chars, -doc_id)) AS longest, max(n_chars) AS n_chars FROM documents GROUP BY source")
def agg_max_by(spark, d):
    return table(spark, d, "documents").groupBy("source").agg(F.max_by("doc_id", F.struct("n_chars", -F.col("doc_id"))).alias("longest"), F.max("n_chars").alias("n_chars"))


def _grouped(name):
    return f"SELECT lang, source, CAST(grouping(lang, source) AS BIGINT) AS g, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY {name}"


def _sums():
    return [F.grouping_id().cast("bigint").alias("g"), F.count("*").alias("n"), F.sum("n_chars").alias("chars")]


@query(_grouped("GROUPING SETS ((lang), (source), ())"))
def grouping_sets(spark, d):
    x = table(spark, d, "documents")
    return x.groupingSets([["lang"], ["source"], []], "lang", "source").agg(*_sums())


@query(_grouped("CUBE (lang, source)"))
def cube(spark, d):
    return table(spark, d, "documents").cube("lang", "source").agg(*_sums())


@query(_grouped("ROLLUP (lang, source)"))
def rollup(spark, d):
    return table(spark, d, "documents").rollup("lang", "source").agg(*_sums())


@query("""SELECT CAST(ts AS DATE) AS day, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM events GROUP BY 1""")
def pivot(spark, d):
    x = table(spark, d, "events").groupBy(F.to_date("ts").alias("day")).pivot("event_type", ["click", "view"]).count()
    return x.na.fill(0)


@query("""SELECT doc_id, 'quality' AS what, CAST(quality AS INT) AS v FROM labels UNION ALL SELECT doc_id, 'toxic', CAST(toxic AS INT) FROM labels""")
def unpivot(spark, d):
    return table(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "what", "v")


@query()
def approx_distinct(spark, d):
    """Sketch of distinct words by language: for exploration only, never under the noise."""
    w = table(spark, d, "documents").select("lang", F.explode(split_words(F.col("text"))).alias("w"))
    return w.groupBy("lang").agg(F.approx_count_distinct("w", 0.02).alias("n"))


@query("""SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, round(percent_rank() OVER v, 9) AS pr,
round(cume_dist() OVER v, 9) AS cd, ntile(4) OVER w AS q FROM orders
WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_orderpriority ORDER BY floor(o_totalprice / 1000))""")
def win_rank_family(spark, d):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    v = Window.partitionBy("o_orderpriority").orderBy(F.floor(F.col("o_totalprice") / 1000))
    return table(spark, d, "orders").select(
        "o_orderkey", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(v).cast("bigint").alias("rk"), F.dense_rank().over(v).cast("bigint").alias("dr"),
        F.round(F.percent_rank().over(v), 9).alias("pr"), F.round(F.cume_dist().over(v), 9).alias("cd"), F.ntile(4).over(w).cast("bigint").alias("q"),
    )


@query("""SELECT o_orderkey, date_diff('day', CAST(lag(o_orderdate) OVER w AS DATE), CAST(o_orderdate AS DATE)) AS since, lead(o_orderkey) OVER w AS next_key
FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)""")
def win_lag_lead(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(spark, d, "orders").select("o_orderkey", F.datediff("o_orderdate", F.lag("o_orderdate").over(w)).cast("bigint").alias("since"), F.lead("o_orderkey").over(w).alias("next_key"))


@query("SELECT o_orderkey, round(avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 4) AS m FROM orders")
def win_rows_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-4, 0)
    return table(spark, d, "orders").select("o_orderkey", F.round(F.avg("o_totalprice").over(w), 4).alias("m"))


@query("""SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS n FROM events""")
def win_range_frame(spark, d):
    w = Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-604800, 0)
    return table(spark, d, "events").select("event_id", F.count("*").over(w).alias("n"))


@query("""SELECT o_custkey, first_value(o_totalprice) OVER w AS a, last_value(o_totalprice) OVER w AS z, nth_value(o_totalprice, 2) OVER w AS b, o_orderkey
FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""")
def win_first_last_nth(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    v = F.col("o_totalprice")
    return table(spark, d, "orders").select("o_custkey", F.first(v).over(w).alias("a"), F.last(v).over(w).alias("z"), F.nth_value(v, 2).over(w).alias("b"), "o_orderkey")


@query("""SELECT user_id, event_type, min(event_id) AS first_id, count(*) AS n FROM (
SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS g FROM events)
GROUP BY user_id, event_type, g""")
def win_islands(spark, d):
    a, b = Window.partitionBy("user_id").orderBy("ts", "event_id"), Window.partitionBy("user_id", "event_type").orderBy("ts", "event_id")
    e = table(spark, d, "events").withColumn("g", F.row_number().over(a) - F.row_number().over(b))
    return e.groupBy("user_id", "event_type", "g").agg(F.min("event_id").alias("first_id"), F.count("*").alias("n")).drop("g")


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def sort_limit_offset(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query("""SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3""")
def topk_per_group(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_custkey", "o_orderkey")


def _keys(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))


for _name, _sql, _op in (
    ("set_union", "UNION", lambda a, b: a.union(b).distinct()),
    ("set_union_all", "UNION ALL", lambda a, b: a.unionAll(b)),
    ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("set_except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    query(f"SELECT c_nationkey AS k FROM customer {_sql} SELECT s_nationkey AS k FROM supplier", _name)(lambda spark, d, op=_op: op(*_keys(spark, d)))


@query("SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY sha256(lower(trim(coalesce(text, ''))))")
def dedup_exact(spark, d):
    x = table(spark, d, "documents").groupBy(F.sha2(F.lower(F.trim(F.coalesce("text", F.lit("")))), 256).alias("h"))
    return x.agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).drop("h")


@query("""SELECT p_partkey, upper(p_name) AS u, substr(p_type, 1, 5) AS s, length(p_name) AS n, replace(p_brand, '#', '-') AS b, reverse(p_brand) AS r,
lpad(CAST(p_size AS VARCHAR), 4, '0') AS z, instr(p_name, 'a') AS i, levenshtein(p_brand, 'Brand#11') AS l, md5(p_name) AS h FROM part""")
def str_functions(spark, d):
    return table(spark, d, "part").select(
        "p_partkey", F.upper("p_name").alias("u"), F.substring("p_type", 1, 5).alias("s"), F.length("p_name").cast("bigint").alias("n"), F.replace("p_brand", F.lit("#"), F.lit("-")).alias("b"),
        F.reverse("p_brand").alias("r"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("z"), F.instr("p_name", "a").cast("bigint").alias("i"), F.levenshtein("p_brand", F.lit("Brand#11")).cast("bigint").alias("l"), F.md5("p_name").alias("h"),
    )


@query(r"""SELECT doc_id, len(regexp_extract_all(text, '[0-9]+')) AS n_numbers, regexp_matches(text, 'licen[sc]e') AS has_license, md5(regexp_replace(text, '[^a-zA-Z]+', ' ', 'g')) AS h FROM documents""")
def regex_functions(spark, d):
    return table(spark, d, "documents").select(
        "doc_id", F.size(F.regexp_extract_all("text", F.lit("[0-9]+"), F.lit(0))).cast("bigint").alias("n_numbers"), F.col("text").rlike("licen[sc]e").alias("has_license"), F.md5(F.regexp_replace("text", "[^a-zA-Z]+", " ")).alias("h")
    )


@query("""SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(extract(quarter FROM o_orderdate) AS BIGINT) AS q, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days,
CAST(CAST(o_orderdate AS DATE) + 30 AS DATE) AS due FROM orders""")
def date_functions(spark, d):
    x = F.col("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.to_date(F.date_trunc("month", x)).alias("month"), F.quarter(x).cast("bigint").alias("q"), F.datediff(x, F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"), F.date_add(F.to_date(x), 30).alias("due"))


@query("""SELECT o_orderkey, round(log2(o_totalprice), 9) AS l, round(exp(-o_totalprice / 1e5), 9) AS e, round(pow(o_totalprice, 0.25), 9) AS p, CAST(floor(o_totalprice / 1000) AS BIGINT) AS f,
((o_orderkey - 7) % 5 + 5) % 5 AS m, least(o_totalprice, 1e5) AS lo FROM orders""")
def math_functions(spark, d):
    v = F.col("o_totalprice")
    return table(spark, d, "orders").select("o_orderkey", F.round(F.log2(v), 9).alias("l"), F.round(F.exp(-v / 1e5), 9).alias("e"), F.round(F.pow(v, F.lit(0.25)), 9).alias("p"), F.floor(v / 1000).cast("bigint").alias("f"), F.pmod(F.col("o_orderkey") - 7, F.lit(5)).alias("m"), F.least(v, F.lit(1e5)).alias("lo"))


@query(f"""WITH w AS (SELECT doc_id, {WORDS} AS w FROM documents)
SELECT doc_id, len(list_distinct(w)) AS n_distinct, len(list_filter(w, lambda x: length(x) > 8)) AS n_long, array_to_string(w[1:5], ' ') AS head,
CAST(list_contains(w, 'the') AS BOOLEAN) AS has_the, CAST(coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) AS BIGINT) AS chars FROM w""")
def array_functions(spark, d):
    w = table(spark, d, "documents").select("doc_id", split_words(F.col("text")).alias("w"))
    return w.select(
        "doc_id", F.size(F.array_distinct("w")).cast("bigint").alias("n_distinct"), F.size(F.filter("w", lambda x: F.length(x) > 8)).cast("bigint").alias("n_long"), F.array_join(F.slice("w", 1, 5), " ").alias("head"),
        F.array_contains("w", "the").alias("has_the"), F.aggregate("w", F.lit(0).cast("bigint"), lambda s, x: s + F.length(x)).alias("chars"),
    )


@query(f"""WITH w AS (SELECT doc_id, unnest({WORDS}) AS w FROM documents), c AS (SELECT doc_id, w, count(*) AS n FROM w GROUP BY ALL)
SELECT doc_id, count(*) AS keys, CAST(sum(n) AS BIGINT) AS total, CAST(max(n) AS BIGINT) AS top FROM c WHERE n >= 2 GROUP BY doc_id""")
def map_functions(spark, d):
    c = table(spark, d, "documents").select("doc_id", F.explode(split_words(F.col("text"))).alias("w")).groupBy("doc_id", "w").agg(F.count("*").alias("n"))
    m = c.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("w", "n"))).alias("m")).withColumn("m", F.map_filter("m", lambda k, v: v >= 2))
    v = F.map_values("m")
    return m.where(F.size("m") > 0).select("doc_id", F.size("m").cast("bigint").alias("keys"), F.aggregate(v, F.lit(0).cast("bigint"), lambda s, x: s + x).alias("total"), F.array_max(v).alias("top"))


@query("SELECT l_orderkey, l_linenumber, 'quantity' AS what, l_quantity AS v FROM lineitem UNION ALL SELECT l_orderkey, l_linenumber, 'tax', l_tax FROM lineitem")
def struct_functions(spark, d):
    parts = F.array(F.struct(F.lit("quantity").alias("what"), F.col("l_quantity").alias("v")), F.struct(F.lit("tax").alias("what"), F.col("l_tax").alias("v")))
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.inline(parts))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def json_functions(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def variant_functions(spark, d):
    return table(spark, d, "events").select("event_id", F.try_variant_get(F.try_parse_json("props"), "$.k", "bigint").alias("k"))


@query("""SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 5) AS norm, label FROM embeddings""")
def vector_functions(spark, d):
    e = F.transform("embedding", lambda x: x.cast("double"))
    return table(spark, d, "embeddings").select("vec_id", F.round(F.sqrt(F.aggregate(e, F.lit(0.0), lambda s, x: s + x * x)), 5).alias("norm"), "label")


@query("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
def subquery_scalar(spark, d):
    table(spark, d, "orders").createOrReplaceTempView("orders_v")
    return spark.sql("SELECT o_orderkey FROM orders_v WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders_v)")


@query("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c.c_custkey AND o_orderpriority = '1-URGENT')")
def subquery_exists(spark, d):
    c, o = table(spark, d, "customer"), table(spark, d, "orders").where("o_orderpriority = '1-URGENT'")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@query("SELECT p_partkey FROM part WHERE p_brand IN (SELECT p_brand FROM part WHERE p_size > 49)")
def subquery_in(spark, d):
    p = table(spark, d, "part")
    return p.join(p.where("p_size > 49").select("p_brand"), "p_brand", "left_semi").select("p_partkey")


@query("SELECT o_orderkey FROM orders o WHERE o_totalprice >= (SELECT max(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
def subquery_correlated(spark, d):
    w = Window.partitionBy("o_custkey")
    return table(spark, d, "orders").withColumn("m", F.max("o_totalprice").over(w)).where("o_totalprice >= m").select("o_orderkey")


RECURSION = "t(n, f) AS (SELECT n, k FROM c WHERE n = 1 UNION ALL SELECT c.n, f + k FROM t JOIN c ON c.n = t.n + 1 WHERE t.n < 15) SELECT n, f FROM t"


@query(f"WITH RECURSIVE c AS (SELECT CAST(l_quantity AS INT) AS n, count(*) AS k FROM lineitem GROUP BY 1), {RECURSION}")
def recursive_cte(spark, d):
    """Lines of at most n pieces, each step from the one before; lines are counted once, before the recursion."""
    counts = table(spark, d, "lineitem").groupBy(F.col("l_quantity").cast("int").alias("n")).agg(F.count("*").alias("k"))
    written(counts, "quantities").createOrReplaceTempView("quantities_v")
    return spark.sql(f"WITH RECURSIVE {RECURSION.replace('FROM c', 'FROM quantities_v c').replace('JOIN c', 'JOIN quantities_v c')}")


@query("SELECT doc_id FROM documents WHERE CAST(('0x' || substr(md5('test|sample|' || doc_id), 1, 13)) AS BIGINT) < 0.1 * 4503599627370496")
def sample_keyed(spark, d):
    from dpcorpus.functions.noise import keyed_integer

    return table(spark, d, "documents").where(keyed_integer("test", "sample", F.col("doc_id"), mac="md5") < 0.1 * 2**52).select("doc_id")


@query("""SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL""")
def stream_tumbling(spark, d):
    from dpcorpus.streaming.windows import tumbling_counts

    return tumbling_counts(table(spark, d, "events"), "1 hour")


@query("""SELECT s AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 15 MINUTE, ts), time_bucket(INTERVAL 15 MINUTE, ts) - INTERVAL 15 MINUTE,
time_bucket(INTERVAL 15 MINUTE, ts) - INTERVAL 30 MINUTE, time_bucket(INTERVAL 15 MINUTE, ts) - INTERVAL 45 MINUTE]) AS s FROM events) GROUP BY ALL""")
def stream_sliding(spark, d):
    from dpcorpus.streaming.windows import sliding_counts

    return sliding_counts(table(spark, d, "events"), "1 hour", "15 minutes")


@query("""SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS b FROM events)) GROUP BY user_id, g""")
def stream_session(spark, d):
    from dpcorpus.streaming.windows import session_counts

    return session_counts(table(spark, d, "events"), "30 minutes")
