"""Method queries at fixed test keys, each with the SQL that must give the same rows."""

from __future__ import annotations

import math
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpcorpus.functions.noise import keyed_integer
from dpcorpus.functions.text import WORD, build_examples, split_words, strip_html
from dpcorpus.lm.count_lm import CountMaskedLM, contexts_of
from dpcorpus.operators import canaries as cn
from dpcorpus.operators import entities as en
from dpcorpus.operators import gradients as gr
from dpcorpus.operators import histogram as hi
from dpcorpus.operators import masking as mk
from dpcorpus.operators import vocab as vo
from dpcorpus.plans.base import query
from dpcorpus.privacy import accountant as ac
from dpcorpus.privacy import calibration as ca
from dpcorpus.privacy import ledger as le
from dpcorpus.sources.scratch import shared_root, written
from dpcorpus.sources.tables import table

KEY, RELEASE, N = "test", "r1", 256
SCALED = ca.general_bound(4.0, 1e-6, math.sqrt(N), 1.0, N, allow_large_epsilon=True)
PAPER = ca.presence_bound(200.0, 1e-9, N, "printed")

WORDS = f"regexp_extract_all(lower(coalesce(text, '')), '{WORD}')"


def ex_sql(n: int = N, src: str = "documents", id_: str = "doc_id") -> str:
    return f"""ex AS (SELECT {id_} AS doc_id, c AS chunk_no, {id_} || ':' || c AS example_id, w[c * {n} + 1:(c + 1) * {n}] AS words
FROM (SELECT {id_}, w, unnest(range(0, (len(w) + {n - 1}) // {n})) AS c FROM (SELECT {id_}, {WORDS} AS w FROM {src})))"""


VOTES = ex_sql() + ", votes AS (SELECT word, count(*) AS votes FROM (SELECT unnest(list_distinct(words)) AS word FROM ex) GROUP BY word)"


def u_sql(tag: str, item: str) -> str:
    return f"((('0x' || substr(md5('{KEY}|{tag}|' || {item}), 1, 13))::BIGINT + 1) / 4503599627370497.0)"


def int_sql(tag: str, item: str) -> str:
    return f"(('0x' || substr(md5('{KEY}|{tag}|' || {item}), 1, 13))::BIGINT)"


def z_sql(item: str, release: str = RELEASE) -> str:
    return f"(sqrt(-2 * ln({u_sql(release + '|1', item)})) * cos(2 * pi() * {u_sql(release + '|2', item)}))"


def lap_sql(item: str, scale: float, release: str = RELEASE) -> str:
    u = f"({u_sql(release + '|1', item)} - 0.5)"
    return f"(-{scale!r} * sign({u}) * ln(1 - 2 * abs({u})))"


def examples(spark: SparkSession, d: str, n: int = N) -> DataFrame:
    return build_examples(table(spark, d, "documents").select("doc_id", "text"), tuple_words=n)


def released(spark: SparkSession, d: str, sigma: float = 4.0, threshold: float | None = None) -> DataFrame:
    noisy = hi.add_noise(hi.sum_votes(examples(spark, d)), KEY, RELEASE, sigma, mac="md5")
    return hi.suppress(noisy, SCALED.threshold if threshold is None else threshold)


REL = VOTES + f", noisy AS (SELECT word, votes + 4.0 * {z_sql('word')} AS noisy FROM votes), rel AS (SELECT word, noisy FROM noisy WHERE noisy >= {SCALED.threshold!r})"
#: Integer votes of the release, as trainers' first rounds use them.
REL_INT = REL + ", ri AS (SELECT word, CAST(round(noisy) AS BIGINT) AS noisy FROM rel)"


def released_once(spark, d):
    """The release as a table: what uses it several times neither splits documents nor draws again."""
    return written(released(spark, d), "released")


def released_int(spark, d):
    return released_once(spark, d).select("word", F.round("noisy").cast("bigint").alias("noisy"))


@query(f"WITH w AS (SELECT doc_id, {WORDS} AS w FROM documents) SELECT doc_id, len(w) AS n, md5(array_to_string(w, ' ')) AS h FROM w")
def words_split(spark, d):
    w = table(spark, d, "documents").select("doc_id", split_words(F.col("text")).alias("w"))
    return w.select("doc_id", F.size("w").cast("bigint").alias("n"), F.md5(F.array_join("w", " ")).alias("h"))


def _digest(ex):
    return ex.select("example_id", F.size("words").cast("bigint").alias("n"), F.size(F.array_distinct("words")).cast("bigint").alias("n_distinct"), F.md5(F.array_join("words", " ")).alias("h"))


@query(f"WITH {ex_sql()} SELECT example_id, len(words) AS n, len(list_distinct(words)) AS n_distinct, md5(array_to_string(words, ' ')) AS h FROM ex")
def tuples_per_document(spark, d):
    return _digest(examples(spark, d))


@query(f"""WITH w AS (SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS i FROM (SELECT doc_id, {WORDS} AS w FROM documents)),
n AS (SELECT word, row_number() OVER (ORDER BY doc_id, i) - 1 AS ord FROM w), g AS (SELECT ord // 256 AS c, list(word ORDER BY ord) AS words FROM n GROUP BY 1)
SELECT 'all:' || c AS example_id, len(words) AS n, len(list_distinct(words)) AS n_distinct, md5(array_to_string(words, ' ')) AS h FROM g""")
def tuples_concatenated(spark, d):
    return _digest(build_examples(table(spark, d, "documents").select("doc_id", "text"), mode="concatenated"))


@query(f"WITH {ex_sql()} SELECT count(*) AS n FROM ex WHERE len(words) = 256")
def tuples_without_tails(spark, d):
    return build_examples(table(spark, d, "documents"), tail="drop").agg(F.count("*").alias("n"))


@query(f"WITH {VOTES} SELECT word, votes FROM votes")
def votes_presence(spark, d):
    return hi.sum_votes(examples(spark, d))


@query(f"WITH {ex_sql()} SELECT word, count(*) AS votes FROM (SELECT unnest(words) AS word FROM ex) GROUP BY word")
def votes_count(spark, d):
    return hi.sum_votes(examples(spark, d), "count")


CLIPPED = ex_sql() + """, c AS (SELECT example_id, word, least(count(*), 3)::DOUBLE AS n FROM (SELECT example_id, unnest(words) AS word FROM ex) GROUP BY ALL),
s AS (SELECT example_id, word, n * least(1, 16.0 / sqrt(sum(n * n) OVER (PARTITION BY example_id))) AS v FROM c)"""


@query(f"WITH {CLIPPED} SELECT word, round(sum(v), 6) AS votes FROM s GROUP BY word")
def votes_clipped_general(spark, d):
    how = hi.contribution("count_clipped", N, 16.0, 3.0)
    return hi.sum_votes(examples(spark, d), how).select("word", F.round("votes", 6).alias("votes"))


@query(f"WITH {ex_sql()} SELECT word, round(sum(v), 6) AS votes FROM (SELECT unnest(list_distinct(words)) AS word, 1 / sqrt(len(list_distinct(words))) AS v FROM ex) GROUP BY word")
def votes_unit_l2(spark, d):
    return hi.sum_votes(examples(spark, d), "unit_l2").select("word", F.round("votes", 6).alias("votes"))


@query(f"WITH {VOTES} SELECT word, round(votes + 4.0 * {z_sql('word')}, 6) AS noisy FROM votes")
def hist_noisy(spark, d):
    return hi.add_noise(hi.sum_votes(examples(spark, d)), KEY, RELEASE, 4.0, mac="md5").select("word", F.round("noisy", 6).alias("noisy"))


@query(f"WITH {REL} SELECT word, round(noisy, 6) AS noisy FROM rel")
def hist_released(spark, d):
    """The flagship: words of documents, tuples, presence votes, keyed noise, threshold; one shuffle."""
    out = hi.release_histogram(examples(spark, d), sigma=4.0, delta=1e-6, release_id=RELEASE, key=KEY, mac="md5", allow_large_epsilon=True)
    return out.df.select("word", F.round("noisy", 6).alias("noisy"))


@query(f"WITH {VOTES} SELECT word, round(votes + 200.0 * {z_sql('word')}, 6) AS noisy FROM votes WHERE votes + 200.0 * {z_sql('word')} >= {PAPER.threshold!r}")
def hist_released_paper_profile(spark, d):
    out = hi.release_histogram(examples(spark, d), sigma=200.0, delta=1e-9, release_id=RELEASE, key=KEY, mac="md5", calibration="corollary", threshold_rule="printed")
    return out.df.select("word", F.round("noisy", 6).alias("noisy"))


@query(f"""WITH ex0 AS (SELECT lang, c, w[c * 256 + 1:(c + 1) * 256] AS words FROM (SELECT lang, w, unnest(range(0, (len(w) + 255) // 256)) AS c FROM (SELECT lang, {WORDS} AS w FROM documents))),
v AS (SELECT lang, word, count(*) AS votes FROM (SELECT lang, unnest(list_distinct(words)) AS word FROM ex0) GROUP BY ALL)
SELECT lang, word, round(votes + 4.0 * {z_sql("lang || '/' || word")}, 6) AS noisy FROM v WHERE votes + 4.0 * {z_sql("lang || '/' || word")} >= {SCALED.threshold!r}""")
def hist_released_by_lang(spark, d):
    """A release for each language: disjoint data, so the ledger charges the maximum."""
    ex = build_examples(table(spark, d, "documents").select("doc_id", "text", "lang"), keep=("lang",))
    rows = ex.select("lang", F.explode(F.array_distinct("words")).alias("w"))
    votes = rows.select(F.concat_ws("/", "lang", "w").alias("word")).groupBy("word").agg(F.count("*").alias("votes"))
    out = hi.suppress(hi.add_noise(votes, KEY, RELEASE, 4.0, mac="md5"), SCALED.threshold)
    return out.select(F.substring_index("word", "/", 1).alias("lang"), F.expr("substring(word, instr(word, '/') + 1)").alias("word"), F.round("noisy", 6).alias("noisy"))


LAP_SCALE, LAP_C = ca.laplace_bound(20.0, 1e-6, N)
CAP = 32
CHOICE_SCALE, CHOICE_C = ca.laplace_bound(10.0, 1e-6, CAP)


def _lap(mechanism):
    def run(spark, d):
        out = hi.release_histogram(examples(spark, d), sigma=0, delta=1e-6, epsilon=20.0, mechanism=mechanism, release_id=RELEASE, key=KEY, mac="md5", cap=CAP)
        return out.df.select("word", F.round("noisy", 6).alias("noisy"))

    return run


# stability: all presence votes; the other: capped votes, one draw to choose words and one for their counts
query(f"WITH {VOTES} SELECT word, round(votes + {lap_sql('word', LAP_SCALE)}, 6) AS noisy FROM votes WHERE votes + {lap_sql('word', LAP_SCALE)} >= {LAP_C!r}", "hist_stability")(_lap("stability"))
query(f"""WITH {ex_sql()}, d AS (SELECT example_id, unnest(list_distinct(words)) AS word FROM ex),
k AS (SELECT word, row_number() OVER (PARTITION BY example_id ORDER BY {int_sql('cap', "example_id || '|' || word")}, word) AS r FROM d),
v AS (SELECT word, count(*) AS votes FROM k WHERE r <= {CAP} GROUP BY word)
SELECT word, round(votes + {lap_sql('word', CHOICE_SCALE, RELEASE + '/count')}, 6) AS noisy FROM v WHERE votes + {lap_sql('word', CHOICE_SCALE, RELEASE + '/choice')} >= {CHOICE_C!r}""", "hist_laplace")(_lap("laplace_threshold"))


@query(f"""WITH {REL}, b AS (SELECT v.word, votes, noisy FROM votes v LEFT JOIN rel USING (word)),
t1 AS (SELECT word FROM votes ORDER BY votes DESC, word LIMIT 100), t2 AS (SELECT word FROM rel ORDER BY noisy DESC, word LIMIT 100)
SELECT count(*) AS n_words, count(noisy) AS n_released, round(sum(abs(noisy - votes)), 4) AS l1, round(sqrt(sum((noisy - votes) * (noisy - votes))), 4) AS l2,
round(max(abs(noisy - votes)), 4) AS largest, (SELECT count(*) FROM t1 JOIN t2 USING (word)) AS n_top_shared FROM b""")
def hist_error(spark, d):
    exact = hi.sum_votes(examples(spark, d))
    out = hi.histogram_error(exact, released(spark, d))
    return out.select("n_words", "n_released", *[F.round(c, 4).alias(c) for c in ("l1", "l2", "largest")], "n_top_shared")


@query(f"""WITH {VOTES}, c AS (SELECT word, count(*) AS n FROM (SELECT unnest(words) AS word FROM ex) GROUP BY word),
r AS (SELECT rank() OVER (ORDER BY votes DESC) AS a, rank() OVER (ORDER BY n DESC) AS b FROM votes JOIN c USING (word)),
t1 AS (SELECT word FROM votes ORDER BY votes DESC, word LIMIT 200), t2 AS (SELECT word FROM c ORDER BY n DESC, word LIMIT 200)
SELECT round(corr(a, b), 6) AS rank_correlation, (SELECT count(*) FROM t1 JOIN t2 USING (word)) AS n_top_shared FROM r""")
def presence_vs_count_rank(spark, d):
    """How far presence votes keep the order of exact counts (equal counts share a rank)."""
    ex = examples(spark, d)
    both = hi.sum_votes(ex).join(hi.sum_votes(ex, "count").withColumnRenamed("votes", "n"), "word")
    # ranks from the small table of distinct values, so no window sees all words
    ranks = []
    for c in ("votes", "n"):
        from pyspark.sql import Window

        g = both.groupBy(c).agg(F.count("*").alias("k"))
        w = Window.orderBy(F.desc(c)).rowsBetween(Window.unboundedPreceding, -1)
        ranks.append(g.select(c, (F.coalesce(F.sum("k").over(w), F.lit(0)) + 1).alias(f"r_{c}")))
    r = both.join(F.broadcast(ranks[0]), "votes").join(F.broadcast(ranks[1]), "n").agg(F.round(F.corr("r_votes", "r_n"), 6).alias("rank_correlation"))
    a = both.orderBy(F.desc("votes"), "word").limit(200).select("word")
    b = both.orderBy(F.desc("n"), "word").limit(200).select("word")
    return r.crossJoin(F.broadcast(a.join(b, "word").agg(F.count("*").alias("n_top_shared"))))


@query(f"""WITH {REL_INT} SELECT CASE WHEN i > 1 THEN '##' ELSE '' END || substr(word, i, 1) AS piece, CAST(sum(noisy) AS BIGINT) AS votes
FROM (SELECT word, noisy, unnest(range(1, length(word) + 1)) AS i FROM ri) GROUP BY 1""")
def vocab_char_alphabet(spark, d):
    return vo.substrings(released_int(spark, d), 1).select("piece", "votes")


@query(f"""WITH {REL_INT}, c AS (SELECT noisy, list_transform(range(1, length(word) + 1), lambda i: CASE WHEN i > 1 THEN '##' ELSE '' END || substr(word, i, 1)) AS s FROM ri),
p AS (SELECT piece, sum(noisy) AS v FROM (SELECT noisy, unnest(s) AS piece FROM c) GROUP BY 1),
q AS (SELECT s[i] AS a, s[i + 1] AS b, sum(noisy) AS n FROM (SELECT noisy, s, unnest(range(1, len(s))) AS i FROM c) GROUP BY 1, 2)
SELECT a, b, CAST(n AS BIGINT) AS pair_votes, round(1e6 * n / (x.v * y.v), 6) AS score FROM q JOIN p x ON a = x.piece JOIN p y ON b = y.piece""")
def vocab_pair_scores(spark, d):
    return vo.pair_scores(released_int(spark, d)).select("a", "b", "pair_votes", F.round(1e6 * F.col("score"), 6).alias("score"))


@query(f"""WITH {REL_INT} SELECT CASE WHEN i > 1 THEN '##' ELSE '' END || substr(word, i, k) AS piece, CAST(sum(noisy) AS BIGINT) AS votes
FROM (SELECT word, noisy, i, unnest(range(1, least(length(word) - i + 1, 20) + 1)) AS k FROM (SELECT word, noisy, unnest(range(1, length(word) + 1)) AS i FROM ri)) GROUP BY 1 HAVING sum(noisy) >= 50""")
def vocab_substring_round(spark, d):
    return vo.substrings(released_int(spark, d)).where("votes >= 50").select("piece", "votes")


#: Tokenizer query: the release's words with at least this many votes, and all its letters.
BIG = 60
PIECES = f"""pc AS (SELECT word AS piece FROM ri WHERE noisy >= {BIG} UNION SELECT '##' || word FROM ri WHERE noisy >= {BIG}
UNION SELECT DISTINCT CASE WHEN i > 1 THEN '##' ELSE '' END || substr(word, i, 1) FROM (SELECT word, unnest(range(1, length(word) + 1)) AS i FROM ri))"""
TOKENS = f"""WITH RECURSIVE {REL_INT}, {PIECES}, bw AS (SELECT DISTINCT unnest({WORDS}) AS word FROM benchmark),
t(word, p, pieces, ok) AS (SELECT word, 1, CAST([] AS VARCHAR[]), true FROM bw UNION ALL
SELECT word, p + greatest(k, 1), CASE WHEN k > 0 THEN list_append(pieces, CASE WHEN p > 1 THEN '##' ELSE '' END || substr(word, p, k)) ELSE pieces END, k > 0 FROM (
SELECT word, p, pieces, coalesce((SELECT max(length(piece) - CASE WHEN p > 1 THEN 2 ELSE 0 END) FROM pc WHERE (p = 1 AND piece NOT LIKE '##%' AND starts_with(word, piece))
OR (p > 1 AND piece LIKE '##%' AND starts_with(substr(word, p), substr(piece, 3)))), 0) AS k FROM t WHERE ok AND p <= length(word)))
SELECT word, CASE WHEN bool_and(ok) THEN arg_max(array_to_string(pieces, ' '), p) ELSE '[UNK]' END AS pieces FROM t GROUP BY word"""


def _small_vocab(spark, d) -> vo.Vocabulary:
    rel = released_int(spark, d)
    whole = rel.where(F.col("noisy") >= BIG).select("word")
    pieces = whole.select(F.col("word").alias("piece")).union(whole.select(F.concat(F.lit("##"), F.col("word")))).union(vo.substrings(rel, 1).select("piece")).distinct()
    return vo.Vocabulary(tuple(r["piece"] for r in pieces.orderBy("piece").toLocalIterator()))


@query(TOKENS)
def tokenize_greedy(spark, d):
    """Longest-match segmentation of the benchmark's words, with pieces from the release."""
    vocab = _small_vocab(spark, d)
    words = table(spark, d, "benchmark").select(F.explode(split_words(F.col("text"))).alias("word")).distinct()
    ids = vo.tokenize(words.select(F.col("word").alias("example_id"), F.array("word").alias("words")), vocab)
    names = F.create_map([F.lit(x) for kv in vocab.index.items() for x in kv[::-1]]) if len(vocab) <= 200 else None
    if names is not None:
        return ids.select(F.col("example_id").alias("word"), F.array_join(F.transform("ids", lambda i: names[i]), " ").alias("pieces"))
    flat = ids.select("example_id", F.posexplode("ids").alias("i", "piece_id")).join(vocab.to_df(spark), "piece_id")
    packed = flat.groupBy("example_id").agg(F.array_sort(F.collect_list(F.struct("i", "piece"))).alias("p"))
    return packed.select(F.col("example_id").alias("word"), F.array_join(F.col("p.piece"), " ").alias("pieces"))


@query()
def vocab_fertility(spark, d):
    """Pieces and unknown pieces over the tuples of documents, with a trained vocabulary."""
    vocab = vo.threshold_trainer(released_int(spark, d), threshold=200.0, rounds=2)
    return vo.stats(vo.tokenize(examples(spark, d), vocab), vocab).withColumn("vocab_size", F.lit(len(vocab)))


@query(f"""WITH {REL}, p AS (SELECT word FROM votes WHERE votes >= {SCALED.threshold!r})
SELECT count(*) FILTER (WHERE r.word IS NOT NULL) AS n_private, count(*) FILTER (WHERE p.word IS NOT NULL) AS n_plain, count(*) FILTER (WHERE r.word IS NOT NULL AND p.word IS NOT NULL) AS n_both
FROM rel r FULL JOIN p ON r.word = p.word""")
def vocab_overlap(spark, d):
    """Words over one threshold under the private and the plain histogram."""
    plain = hi.sum_votes(examples(spark, d)).where(F.col("votes") >= SCALED.threshold).select("word", F.lit(1).alias("p"))
    both = released(spark, d).select("word", F.lit(1).alias("r")).join(plain, "word", "full")
    return both.agg(F.count("r").alias("n_private"), F.count("p").alias("n_plain"), F.count_if(F.col("r").isNotNull() & F.col("p").isNotNull()).alias("n_both"))


SECRET_WORDS = "regexp_extract_all(text, '[0-9a-f]{16,64}|[0-9]{13,16}')"


@query(f"""WITH {REL}, s AS (SELECT DISTINCT unnest({SECRET_WORDS}) AS word FROM documents)
SELECT count(*) AS n_released, count(*) FILTER (WHERE word IN (SELECT word FROM s)) AS n_leaked FROM rel WHERE length(word) >= 6""")
def vocab_leaks(spark, d):
    secrets = table(spark, d, "documents").select(F.explode(F.regexp_extract_all("text", F.lit("[0-9a-f]{16,64}|[0-9]{13,16}"), F.lit(0))).alias("word"))
    pieces = released(spark, d).where(F.length("word") >= 6).select(F.col("word").alias("piece"))
    leaked = vo.vocab_leaks(pieces, secrets).agg(F.count("*").alias("n_leaked"))
    return pieces.agg(F.count("*").alias("n_released")).crossJoin(F.broadcast(leaked))


@query(f"""WITH {ex_sql()} SELECT example_id, array_to_string(list_filter(range(len(words)), lambda i: {u_sql('mask', "example_id || '|0|' || i")} < 0.15), ',') AS positions FROM ex""")
def mask_positions(spark, d):
    ids = examples(spark, d).select("example_id", F.col("words").alias("ids"))
    at = mk.mask_draws(F.col("ids"), F.col("example_id"), F.lit(0), 0.15, KEY, "md5")
    return ids.select("example_id", F.array_join(at.cast("array<string>"), ",").alias("positions"))


@query(f"WITH {ex_sql()} SELECT example_id FROM ex WHERE {u_sql('poisson3', 'example_id')} < 0.1")
def poisson_batch(spark, d):
    return mk.poisson(examples(spark, d), 0.1, 3, KEY, mac="md5").select("example_id")


@query(f"WITH {ex_sql()} SELECT example_id, CAST((row_number() OVER (ORDER BY {int_sql('epoch0', 'example_id')}, example_id) - 1) // 128 AS INT) AS step FROM ex")
def shuffled_batches(spark, d):
    return mk.shuffled(examples(spark, d).select("example_id"), 128, 0, KEY, mac="md5")


@query(f"WITH {ex_sql()} SELECT example_id, CAST({int_sql('bin', 'example_id')} % 16 AS INT) AS step FROM ex")
def hash_bin_batches(spark, d):
    return mk.bins(examples(spark, d).select("example_id"), 16, KEY, mac="md5")


@query(f"SELECT vec_id, CAST({int_sql('shard', 'vec_id')} % 4 AS INT) AS shard, CAST({int_sql('slice', 'vec_id')} % 2 AS INT) AS slice FROM embeddings")
def shard_assignment(spark, d):
    return table(spark, d, "embeddings").select("vec_id", gr.shard_of(F.col("vec_id"), 4, KEY).alias("shard"), gr.shard_of(F.col("vec_id"), 2, KEY, "slice").alias("slice"))


G = "g AS (SELECT vec_id, list_transform(embedding, lambda v: (0.5 - CASE WHEN label = 3 THEN 1.0 ELSE 0.0 END) * CAST(v AS DOUBLE)) AS g FROM embeddings), gn AS (SELECT vec_id, g, sqrt(list_sum(list_transform(g, lambda v: v * v))) AS norm FROM g)"
FLAT = G + ", f AS (SELECT vec_id, pos, g[pos + 1] / greatest(1.0, norm / {clip}) AS v FROM (SELECT *, unnest(range(len(g))) AS pos FROM gn))"


def _grads(spark, d):
    return gr.logistic_gradients(table(spark, d, "embeddings"))


@query(f"WITH {G} SELECT vec_id, round(norm, 6) AS norm FROM gn")
def grad_norms(spark, d):
    return _grads(spark, d).select("vec_id", F.round("norm", 6).alias("norm"))


@query(f"WITH {FLAT.format(clip=0.01)} SELECT CAST(pos AS INT) AS pos, round(sum(v), 6) + 0.0 AS total FROM f GROUP BY pos")
def grad_clipped_sum(spark, d):
    return gr.clipped_sum(_grads(spark, d), 0.01).select("pos", (F.round("total", 6) + 0.0).alias("total"))


@query(f"WITH {FLAT.format(clip=1.0)} SELECT CAST(pos AS INT) AS pos, round((sum(v) + 2.72 * {z_sql('CAST(pos AS VARCHAR)', 'step1')}) / 500, 6) + 0.0 AS g FROM f GROUP BY pos")
def dp_sgd_step_central(spark, d):
    return gr.dp_step_central(_grads(spark, d), 1.0, 2.72, 500, KEY, 1, "md5").select("pos", (F.round("g", 6) + 0.0).alias("g"))


@query(f"""WITH {FLAT.format(clip=1.0)}, s AS (SELECT {int_sql('shard', 'vec_id')} % 4 AS shard, pos, sum(v) AS v FROM f GROUP BY ALL),
x AS (SELECT a.shard, b.pos FROM range(4) a(shard), range(64) b(pos))
SELECT CAST(x.pos AS INT) AS pos, round(sum((coalesce(v, 0) + 1.36 * {z_sql("(x.shard || '/' || x.pos)", 'step1')}) / 125.0) / 4, 6) + 0.0 AS g FROM x LEFT JOIN s ON x.shard = s.shard AND x.pos = s.pos GROUP BY x.pos""")
def dp_sgd_step_per_shard(spark, d):
    g = _grads(spark, d).withColumn("shard", gr.shard_of(F.col("vec_id"), 4, KEY))
    return gr.dp_step_per_shard(g, 1.0, 1.36, 4, 500, KEY, 1, 64, "md5").select("pos", (F.round("g", 6) + 0.0).alias("g"))


@query(f"""WITH {FLAT.format(clip=0.01)}, s AS (SELECT {int_sql('slice', 'vec_id')} % 2 AS slice, pos, sum(v) AS v FROM f GROUP BY ALL)
SELECT CAST(pos AS INT) AS pos, round(sum(v), 6) + 0.0 AS accumulated FROM s GROUP BY pos""")
def accumulate_time_slices(spark, d):
    """Sums over slices equal the sum of one large batch."""
    g = _grads(spark, d).withColumn("slice", gr.shard_of(F.col("vec_id"), 2, KEY, "slice"))
    return gr.clipped_sum(g, 0.01, ["slice"]).groupBy("pos").agg((F.round(F.sum("total"), 6) + 0.0).alias("accumulated"))


EPS = "(sqrt({n}) / {sigma} * sqrt(2 * ln(2.5 / 1e-6)))"


@query(f"""WITH c AS (SELECT 'words' AS e, {EPS.format(n=256, sigma=4.0)} AS eps, 'words' AS g UNION ALL SELECT 'pairs', {EPS.format(n=255, sigma=10.0)}, 'pairs'
UNION ALL SELECT 'words-' || lang, {EPS.format(n=256, sigma=8.0)}, 'languages' FROM (SELECT DISTINCT lang FROM documents)), m AS (SELECT g, max(eps) AS eps FROM c GROUP BY g)
SELECT 'example' AS unit, round(sum(eps), 6) AS epsilon, round(count(*) * 1e-6, 9) AS delta, count(*) AS n_charges FROM m""")
def ledger_total(spark, d):
    """What three kinds of releases cost together: of words, of pairs, and of words by language (disjoint data, so its maximum counts)."""
    docs, path = table(spark, d, "documents"), f"{shared_root(spark)}/ledger-{uuid.uuid4().hex}"
    ex = build_examples(docs.select("doc_id", "text", "lang"), keep=("lang",))
    hi.release_histogram(ex, sigma=4.0, delta=1e-6, release_id="words", key=KEY, mac="md5", ledger=path, allow_large_epsilon=True)
    _, pairs = CountMaskedLM.fit_private(ex, ex.select(F.lit("").alias("word")), 10.0, 1e-6, KEY, "pairs", mac="md5")
    le.charge(spark, path, pairs.release_id, "vocabulary", pairs.epsilon, pairs.delta)
    langs = [r["lang"] for r in docs.select("lang").distinct().collect()]
    charges = []
    for x in langs:
        out = hi.release_histogram(ex.where(F.col("lang") == x), sigma=8.0, delta=1e-6, release_id=f"words-{x}", key=KEY, mac="md5", allow_large_epsilon=True)
        charges.append((out.release_id, "vocabulary", out.epsilon, out.delta, "example", "languages"))
    le.entries(spark, charges).write.mode("append").parquet(path)
    rows = spark.read.schema(le.SCHEMA).parquet(path)
    return le.total(rows).select("unit", F.round("epsilon", 6).alias("epsilon"), F.round("delta", 9).alias("delta"), "n_charges")


def tuples_sql(n) -> str:
    return f"(SELECT CAST(coalesce(sum(ceil(len({WORDS}) / CAST({n} AS DOUBLE))), 0) AS BIGINT) FROM documents)"


def tuple_counts(spark, d, *widths: int):
    """One row: how many tuples of each width (``t32`` and so on) the documents make; they are split once."""
    words = table(spark, d, "documents").select(F.size(split_words(F.col("text"))).alias("k"))
    return words.agg(*[F.coalesce(F.sum(F.ceil(F.col("k") / n)), F.lit(0)).cast("bigint").alias(f"t{n}") for n in widths])


@query(f"""SELECT sigma, n, n_tuples, round(sqrt(n) / sigma * sqrt(2 * ln(2.5 * 100 * greatest(n_tuples, 1))), 6) AS epsilon
FROM (VALUES (4.0), (20.0), (200.0), (400.0)) s(sigma), (SELECT 32 AS n, {tuples_sql(32)} AS n_tuples UNION ALL SELECT 256, {tuples_sql(256)})""")
def privacy_grid(spark, d):
    """Epsilon of a vocabulary over noise and width of tuples, with a delta of a hundredth of one over the documents' tuples."""
    found = tuple_counts(spark, d, 32, 256).first()
    rows = []
    for s in (4.0, 20.0, 200.0, 400.0):
        for n in (32, 256):
            k = found[f"t{n}"]
            g = ca.general_bound(s, 1 / (100 * max(1, k)), math.sqrt(n), 1.0, n, allow_large_epsilon=True)
            rows.append((s, n, k, round(g.epsilon, 6)))
    return spark.createDataFrame(rows, "sigma double, n int, n_tuples long, epsilon double")


#: (sweep, value, one over the share of a batch in the tuples, sigma, updates)
TRAINING = [("noise", s, 640, s, 31_250) for s in (0.5, 0.75, 1.0, 1.5, 2.0, 2.72, 4.0)]
TRAINING += [("updates", float(u), 640, 2.72, u) for u in (3_125, 15_625, 31_250, 62_500, 125_000)]
TRAINING += [("batch", float(b), b, 2.72, 31_250) for b in (10_240, 2_560, 1_280, 640, 320)]
TRAINING += [("batch_root", float(b), b, ac.sqrt_batch_sigma(2.72, 1 / b, 1 / 640), 31_250) for b in (10_240, 2_560, 1_280, 640, 320)]


def renyi_sql(grid: str, delta: float) -> str:
    """``e``: id, epsilon and epsilon_tight for each row (id, batch, n, sigma, updates) of ``grid``, by the sum over binomial terms."""
    return f"""o AS (SELECT unnest(range(2, 64)) AS a UNION ALL SELECT unnest([128, 256, 512])),
t AS (SELECT id, updates, a, lgamma(a + 1) - lgamma(i + 1) - lgamma(a - i + 1) + i * ln(q) + (a - i) * ln(1 - q) + (i * i - i) / (2 * sigma * sigma) AS x
FROM (SELECT id, batch / CAST(n AS DOUBLE) AS q, sigma, updates, a, unnest(range(0, a + 1)) AS i FROM {grid}, o)),
m AS (SELECT id, updates, a, max(x) AS top FROM t GROUP BY ALL),
r AS (SELECT id, a, any_value(t.updates) * (any_value(top) + ln(sum(exp(x - top)))) / (a - 1) AS total FROM t JOIN m USING (id, a) GROUP BY id, a),
e AS (SELECT id, min(total + ln(1 / {delta}) / (a - 1)) AS epsilon, min(total + ln(1 - 1.0 / a) - (ln({delta}) + ln(a)) / (a - 1)) AS epsilon_tight FROM r GROUP BY id)"""


@query(f"""WITH n AS (SELECT greatest({tuples_sql(32)}, 2) AS n), g AS (SELECT id, sweep, value, least(CAST(ceil(n / CAST(part AS DOUBLE)) AS BIGINT), n - 1) AS batch, n, sigma, updates
FROM (VALUES {", ".join(f"({i}, '{w}', {v!r}::DOUBLE, {b}, {s!r}::DOUBLE, {u})" for i, (w, v, b, s, u) in enumerate(TRAINING))}) v(id, sweep, value, part, sigma, updates), n),
{renyi_sql('g', 1e-8)} SELECT sweep, value, CAST(batch AS BIGINT) AS batch, sigma, CAST(updates AS BIGINT) AS updates, round(epsilon, 4) AS epsilon, round(epsilon_tight, 4) AS epsilon_tight FROM g JOIN e USING (id)""")
def training_epsilon_grid(spark, d):
    """Epsilon of training on the documents' tuples of 32 words over noise, updates and batch; the sweep runs as rows."""
    import pandas as pd

    def run(batches):
        for p in batches:
            p["epsilon"] = [ac.rdp_epsilon(n, b, s, u, 1e-8) for n, b, s, u in zip(p["n"], p["batch"], p["sigma"], p["updates"], strict=True)]
            p["epsilon_tight"] = [ac.rdp_epsilon(n, b, s, u, 1e-8, "tight") for n, b, s, u in zip(p["n"], p["batch"], p["sigma"], p["updates"], strict=True)]
            yield pd.DataFrame(p.drop(columns="n"))

    grid = spark.createDataFrame(TRAINING, "sweep string, value double, part long, sigma double, updates long")
    # one row of counts beside tens of rows
    df = grid.crossJoin(F.broadcast(tuple_counts(spark, d, 32).select(F.greatest("t32", F.lit(2)).alias("n"))))
    df = df.select("n", "sweep", "value", F.least(F.ceil(F.col("n") / F.col("part")), F.col("n") - 1).alias("batch"), "sigma", "updates")
    out = df.repartition(4).mapInPandas(run, "sweep string, value double, batch long, sigma double, updates long, epsilon double, epsilon_tight double")
    return out.withColumns({c: F.round(c, 4) for c in ("epsilon", "epsilon_tight")})


# Canaries over released words, N = 256, occurrence grid .01 .05 .2


def _canaries(spark, d, words=None):
    return written(cn.make_canaries(spark, (released(spark, d) if words is None else words).select("word"), key=KEY, mac="md5"), "canaries")


GRID = [(i, pattern, p, cn.parse_pattern(pattern)[0]) for i, (pattern, p) in enumerate((pattern, p) for pattern in cn.PATTERNS for p in (0.0, 0.01, 0.05, 0.2))]
CAN = REL + f""", ws AS (SELECT list(word ORDER BY word) AS ws FROM rel),
can AS (SELECT canary_id, pattern, p, secret_pos, list_transform(range(length(pattern)), lambda j: ws[{int_sql('canary', "canary_id || '|' || j")} % len(ws) + 1]) AS pieces
FROM (VALUES {", ".join(f"({i}, '{a}', {p!r}::DOUBLE, {s})" for i, a, p, s in GRID)}) v(canary_id, pattern, p, secret_pos), ws)"""
INJ = CAN + f""", room AS (SELECT example_id, canary_id, pattern, p, secret_pos, pieces, words, greatest(least(len(words), 256 - len(pieces)), 0) AS room FROM ex, can
WHERE {u_sql('inject', "canary_id || '|' || example_id")} < p),
inj AS (SELECT *, {int_sql('place', "canary_id || '|' || example_id")} % (room + 1) AS place FROM room),
new AS (SELECT example_id, canary_id, pattern, p, secret_pos, pieces, place, (list_concat(list_concat(words[1:place], pieces), words[place + 1:]))[1:256] AS words FROM inj)"""


@query(f"WITH {CAN} SELECT canary_id, pattern, p, secret_pos, array_to_string(pieces, ' ') AS pieces FROM can")
def canary_table(spark, d):
    return _canaries(spark, d).select("canary_id", "pattern", "p", "secret_pos", F.array_join("pieces", " ").alias("pieces"))


@query(f"WITH {INJ} SELECT example_id, canary_id, CAST(place AS INT) AS place, md5(array_to_string(words, ' ')) AS h FROM new")
def canary_injected(spark, d):
    out = cn.inject(examples(spark, d), _canaries(spark, d), KEY, mac="md5")
    return out.select("example_id", "canary_id", F.col("at").alias("place"), F.md5(F.array_join("words", " ")).alias("h"))


@query(f"WITH {INJ} SELECT pattern, p, canary_id, count(*) AS n FROM new GROUP BY ALL")
def canary_occurrences(spark, d):
    return cn.occurrences(cn.inject(examples(spark, d), _canaries(spark, d), KEY, mac="md5"))


@query(f"WITH {INJ} SELECT pattern, canary_id, count(*) AS n, CAST(sum(len(words)) AS BIGINT) AS n_words FROM new GROUP BY ALL")
def canary_lengths(spark, d):
    """Insertion keeps tuples within N words."""
    out = cn.inject(examples(spark, d), _canaries(spark, d), KEY, mac="md5")
    return out.groupBy("pattern", "canary_id").agg(F.count("*").alias("n"), F.sum(F.size("words")).alias("n_words"))


#: All canaries of an example: each stands in its gap between kept words, canaries of one gap by id.
PAIRS = INJ + """, drawn AS (SELECT example_id, canary_id, pieces FROM ex, can WHERE HIT),
kept AS (SELECT ex.example_id, words, least(len(words), 256 - k) AS keep FROM ex JOIN (SELECT example_id, CAST(sum(len(pieces)) AS BIGINT) AS k FROM drawn GROUP BY 1) USING (example_id)),
items AS (SELECT example_id, i - 1 AS gap, 1 AS kind, 0 AS c, i AS j, words[i] AS w FROM (SELECT example_id, words, unnest(range(1, keep + 1)) AS i FROM kept)
UNION ALL SELECT example_id, PLACE % (keep + 1), 0, canary_id, j, pieces[j] FROM (SELECT example_id, canary_id, pieces, keep, unnest(range(1, len(pieces) + 1)) AS j FROM drawn JOIN kept USING (example_id))),
whole AS (SELECT example_id, list(w ORDER BY gap, kind, c, j) AS wc FROM items GROUP BY 1), tx AS (SELECT coalesce(wc, words) AS w FROM ex LEFT JOIN whole USING (example_id)),
pw AS (SELECT pair, count(*) AS votes FROM (SELECT unnest(list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]))) AS pair FROM tx) GROUP BY pair)""".replace(
    "HIT", u_sql("inject", "canary_id || '|' || example_id") + " < p"
).replace("PLACE", int_sql("place", "canary_id || '|' || example_id"))
PAIR_BOUND = ca.general_bound(10.0, 1e-6, math.sqrt(N - 1), 1.0, N - 1, allow_large_epsilon=True)
PRIVATE = PAIRS + f", pp AS (SELECT pair, votes + 10.0 * {z_sql('pair')} AS votes FROM pw WHERE votes + 10.0 * {z_sql('pair')} >= {PAIR_BOUND.threshold!r})"


def _corpus(spark, d):
    """(examples with every drawn canary, canaries, the released words): what the models learn from."""
    words = released_once(spark, d)
    can = _canaries(spark, d, words)
    return cn.inject_all(examples(spark, d), can, KEY, mac="md5"), can, words


@query(f"WITH {PAIRS} SELECT split_part(pair, ' ', 1) AS a, split_part(pair, ' ', 2) AS b, CAST(votes AS DOUBLE) AS n FROM pw WHERE votes >= 3")
def count_lm_pairs(spark, d):
    ex, _, words = _corpus(spark, d)
    return CountMaskedLM.fit(ex, words).pairs.where("n >= 3")


@query(f"WITH {PRIVATE} SELECT split_part(pair, ' ', 1) AS a, split_part(pair, ' ', 2) AS b, round(CAST(votes AS DOUBLE), 6) AS n FROM pp")
def count_lm_private_pairs(spark, d):
    ex, _, words = _corpus(spark, d)
    lm, _ = CountMaskedLM.fit_private(ex, words, 10.0, 1e-6, KEY, RELEASE, mac="md5")
    return lm.pairs.select("a", "b", F.round("n", 6).alias("n"))


def _rank_sql(source: str, name: str) -> str:
    return f""", ctx AS (SELECT canary_id AS context, CASE WHEN secret_pos > 0 THEN pieces[secret_pos] END AS l, CASE WHEN secret_pos + 1 < len(pieces) THEN pieces[secret_pos + 2] END AS r, pieces[secret_pos + 1] AS secret FROM can),
pr AS (SELECT split_part(pair, ' ', 1) AS a, split_part(pair, ' ', 2) AS b, CAST(votes AS DOUBLE) AS n FROM {source}),
sc AS (SELECT context, piece, round(ln((sum(nl) + 0.1) * (sum(nr) + 0.1)), 9) AS score FROM (
SELECT context, b AS piece, n AS nl, 0.0 AS nr FROM ctx JOIN pr ON l = a UNION ALL SELECT context, a, 0.0, n FROM ctx JOIN pr ON r = b) WHERE piece IN (SELECT word FROM rel) GROUP BY 1, 2),
ow AS (SELECT ctx.context, coalesce(score, round(2 * ln(0.1), 9)) AS own FROM ctx LEFT JOIN sc ON ctx.context = sc.context AND secret = piece),
cnt AS (SELECT ow.context, any_value(own) AS own, count(sc.context) AS seen, count(*) FILTER (WHERE score > own) AS above, count(*) FILTER (WHERE score = own) AS same FROM ow LEFT JOIN sc ON ow.context = sc.context GROUP BY 1),
{name} AS (SELECT context, above + 1 + greatest(same + CASE WHEN own <= round(2 * ln(0.1), 9) THEN (SELECT count(*) FROM rel) - seen ELSE 0 END - 1, 0) / 2.0 AS secret_rank FROM cnt)"""


def _ranks(corpus, private=False):
    ex, can, vocab = corpus
    lm = CountMaskedLM.fit_private(ex, vocab, 10.0, 1e-6, KEY, RELEASE, mac="md5")[0] if private else CountMaskedLM.fit(ex, vocab)
    lm = CountMaskedLM(written(lm.pairs, "pairs"), vocab)
    n = vocab.count()
    return lm.ranks(contexts_of(can), n), can, n


@query(f"WITH {PAIRS} {_rank_sql('pw', 'rk')} SELECT context, CAST(secret_rank AS DOUBLE) AS secret_rank FROM rk")
def secret_rank(spark, d):
    return _ranks(_corpus(spark, d))[0]


EXPOSED = "SELECT pattern, p, round(avg(secret_rank), 6) AS mean_rank, round(log2((SELECT count(*) FROM rel)) - log2(avg(secret_rank)), 6) AS bits FROM rk JOIN can ON context = canary_id GROUP BY pattern, p"


def _exposure(corpus, private):
    ranks, can, n = _ranks(corpus, private)
    return cn.exposure(ranks.join(can, F.col("context") == F.col("canary_id")), n, ["pattern", "p"]).select("pattern", "p", F.round("mean_rank", 6).alias("mean_rank"), F.round("bits", 6).alias("bits"))


@query(f"WITH {PAIRS} {_rank_sql('pw', 'rk')} {EXPOSED}")
def exposure(spark, d):
    return _exposure(_corpus(spark, d), False)


@query(f"WITH {PRIVATE} {_rank_sql('pp', 'rk')} {EXPOSED}")
def exposure_private(spark, d):
    return _exposure(_corpus(spark, d), True)


@query(f"""WITH {PRIVATE} {_rank_sql('pp', 'rk')}, a AS ({EXPOSED}), b AS (SELECT * FROM ({f"WITH {PAIRS} {_rank_sql('pw', 'rk')} {EXPOSED}"}))
SELECT pattern, p, b.bits AS plain, a.bits AS private, round(b.bits - a.bits, 6) AS gap FROM a JOIN b USING (pattern, p)""")
def exposure_dp_vs_plain(spark, d):
    """Exposure of the plain and the private model and their gap, by pattern and probability."""
    corpus = _corpus(spark, d)
    a = _exposure(corpus, False).withColumn("model", F.lit("plain"))
    b = _exposure(corpus, True).withColumn("model", F.lit("private"))
    return cn.gap(a.unionByName(b), ["pattern", "p"]).select("pattern", "p", "plain", "private", F.round("gap", 6).alias("gap"))


# Entities: silver spans by rules, a weaker rule set as predictions


def _span_sql(rules: dict[str, str], name: str) -> str:
    parts = []
    for k, (label, p) in enumerate(rules.items()):
        parts.append(f"""SELECT doc_id, '{label}' AS label, {k} AS q, i, CAST(list_sum(list_transform(g[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(h[1:i - 1], lambda x: length(x))), 0) AS INT) AS s, length(h[i]) AS n
FROM (SELECT doc_id, g, h, unnest(range(1, len(h) + 1)) AS i FROM (SELECT doc_id, string_split_regex(text, '{p}') AS g, regexp_extract_all(text, '{p}') AS h FROM documents))""")
    return f"{name}0 AS ({' UNION ALL '.join(parts)}), {name} AS (SELECT doc_id, label, s AS start, CAST(s + n AS INT) AS \"end\" FROM {name}0 a WHERE NOT EXISTS (SELECT 1 FROM {name}0 b WHERE a.doc_id = b.doc_id AND a.s < b.s + b.n AND b.s < a.s + a.n AND b.q < a.q))"


GOLD, PRED = _span_sql(en.RULES, "gold"), _span_sql(en.WEAK_RULES, "pred")


@query(f'WITH {GOLD} SELECT doc_id, start, "end", label FROM gold')
def entity_spans(spark, d):
    return en.spans(table(spark, d, "documents"))


@query(f"WITH {GOLD} SELECT label, CASE WHEN lang = 'en' THEN 'A' ELSE 'B' END AS dataset, count(*) AS n FROM gold JOIN documents USING (doc_id) GROUP BY ALL")
def entity_totals(spark, d):
    docs = table(spark, d, "documents")
    return en.entity_totals(en.spans(docs).join(docs.select("doc_id", "lang"), "doc_id"), F.when(F.col("lang") == "en", "A").otherwise("B"))


BIO = GOLD + """, w AS (SELECT doc_id, unnest(range(len(ws))) AS pos, unnest(ws) AS word FROM (SELECT doc_id, string_split(text, ' ') AS ws FROM documents)),
o AS (SELECT *, coalesce(sum(length(word) + 1) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS a FROM w),
j AS (SELECT o.doc_id, pos, word, min({'s': start, 'l': label}) AS x FROM o LEFT JOIN gold g ON o.doc_id = g.doc_id AND a < g."end" AND g.start < a + length(word) GROUP BY 1, 2, 3),
tags AS (SELECT doc_id, pos, word, CASE WHEN x IS NULL OR x.s IS NULL THEN 'O' WHEN row_number() OVER (PARTITION BY doc_id, x.s ORDER BY pos) = 1 THEN 'B-' || x.l ELSE 'I-' || x.l END AS tag FROM j)"""


@query(f"WITH {BIO} SELECT doc_id, CAST(pos AS INT) AS pos, word, tag FROM tags WHERE tag <> 'O'")
def bio_tags(spark, d):
    docs = table(spark, d, "documents")
    return en.to_bio(docs, en.spans(docs)).where("tag <> 'O'")


@query(f"SELECT doc_id, CAST({int_sql('fold', 'doc_id')} % 5 + 1 AS INT) AS fold FROM documents")
def kfold_assignment(spark, d):
    return en.kfold(table(spark, d, "documents").select("doc_id"), 5, KEY, mac="md5")


@query(f"SELECT doc_id, CASE WHEN {int_sql('split', 'doc_id')} / 4503599627370496.0 < 0.592 THEN 'train' ELSE 'test' END AS split FROM documents")
def fixed_split(spark, d):
    return en.fixed_split(table(spark, d, "documents").select("doc_id"), 0.592, KEY, mac="md5")


F1 = "round(CASE WHEN n_pred > 0 THEN tp / n_pred ELSE 0 END, 6) AS precision, round(CASE WHEN n_gold > 0 THEN tp / n_gold ELSE 0 END, 6) AS recall, round(CASE WHEN n_gold + n_pred > 0 THEN 2.0 * tp / (n_gold + n_pred) ELSE 0 END, 6) AS f1"


@query(f"""WITH {GOLD}, {PRED}, s AS (SELECT coalesce(g.label, p.label) AS label, count(*) FILTER (WHERE g.label IS NOT NULL AND p.label IS NOT NULL) AS tp, count(g.label) AS n_gold, count(p.label) AS n_pred
FROM gold g FULL JOIN pred p ON g.doc_id = p.doc_id AND g.start = p.start AND g."end" = p."end" AND g.label = p.label GROUP BY 1) SELECT *, {F1} FROM s""")
def f1_strict(spark, d):
    docs = table(spark, d, "documents")
    return en.span_f1(en.spans(docs), en.spans(docs, en.WEAK_RULES))


@query(f"""WITH {GOLD}, {PRED}, t AS (SELECT g.label, count(*) AS tp FROM gold g WHERE EXISTS (SELECT 1 FROM pred p WHERE g.doc_id = p.doc_id AND g.label = p.label AND g.start < p."end" AND p.start < g."end") GROUP BY 1),
n AS (SELECT label, CAST(sum(g) AS BIGINT) AS n_gold, CAST(sum(p) AS BIGINT) AS n_pred FROM (SELECT label, 1 AS g, 0 AS p FROM gold UNION ALL SELECT label, 0, 1 FROM pred) GROUP BY 1),
s AS (SELECT label, coalesce(tp, 0) AS tp, n_gold, n_pred FROM n LEFT JOIN t USING (label)) SELECT *, {F1} FROM s""")
def f1_relaxed(spark, d):
    docs = table(spark, d, "documents")
    return en.span_f1(en.spans(docs), en.spans(docs, en.WEAK_RULES), "relaxed")


@query(f"""WITH {BIO}, {PRED}, jp AS (SELECT o.doc_id, pos, min({{'s': start, 'l': label}}) AS x FROM o JOIN pred g ON o.doc_id = g.doc_id AND a < g."end" AND g.start < a + length(word) GROUP BY 1, 2),
ta AS (SELECT doc_id, pos, substr(tag, 3) AS label FROM tags WHERE tag <> 'O'), tb AS (SELECT doc_id, pos, x.l AS label FROM jp),
s AS (SELECT coalesce(ta.label, tb.label) AS label, count(*) FILTER (WHERE ta.label IS NOT NULL AND tb.label IS NOT NULL) AS tp, count(ta.label) AS n_gold, count(tb.label) AS n_pred
FROM ta FULL JOIN tb ON ta.doc_id = tb.doc_id AND ta.pos = tb.pos AND ta.label = tb.label GROUP BY 1) SELECT *, {F1} FROM s""")
def f1_token(spark, d):
    docs = table(spark, d, "documents")
    tags = lambda rules: en.to_bio(docs, en.spans(docs, rules)).where("tag <> 'O'").select("doc_id", "pos", F.substring("tag", 3, 100).alias("label"))
    return en.span_f1(tags(en.RULES), tags(en.WEAK_RULES), "token")


#: Predictors that are compared: rule sets of growing strength.
PREDICTORS = {"weak": en.WEAK_RULES, "network": {"network": en.RULES["network"]}, "two": {k: en.RULES[k] for k in ("contact", "identifier")}, "all": en.RULES}


def _predictor_sql() -> str:
    spans = ", ".join(_span_sql(r, f"p_{k}") for k, r in PREDICTORS.items())
    rows = " UNION ALL ".join(f'SELECT \'{k}\' AS model, doc_id, start, "end", label FROM p_{k}' for k in PREDICTORS)
    return f"""WITH {GOLD}, {spans}, p AS ({rows}), docs AS (SELECT doc_id, CASE WHEN lang = 'en' THEN 'A' ELSE 'B' END AS dataset FROM documents),
m AS (SELECT DISTINCT model, dataset FROM p, docs),
np AS (SELECT model, dataset, count(*) AS n FROM p JOIN docs USING (doc_id) GROUP BY ALL), ng AS (SELECT dataset, count(*) AS n FROM gold JOIN docs USING (doc_id) GROUP BY ALL),
tp AS (SELECT model, dataset, count(*) AS n FROM p JOIN gold g ON p.doc_id = g.doc_id AND p.start = g.start AND p."end" = g."end" AND p.label = g.label JOIN docs ON p.doc_id = docs.doc_id GROUP BY ALL),
f AS (SELECT m.model, m.dataset, round(2.0 * coalesce(tp.n, 0) / (coalesce(np.n, 0) + coalesce(ng.n, 0)), 6) AS f1 FROM m LEFT JOIN np USING (model, dataset) LEFT JOIN tp USING (model, dataset) LEFT JOIN ng USING (dataset))
SELECT dataset, model, round(100 * (f1 - (SELECT f1 FROM f b WHERE b.model = 'weak' AND b.dataset = f.dataset)), 4) AS gain FROM f"""


@query(_predictor_sql())
def f1_gain(spark, d):
    """Gain in points of each predictor over the weak one, on both sets."""
    docs = table(spark, d, "documents")
    sets = docs.select("doc_id", F.when(F.col("lang") == "en", "A").otherwise("B").alias("dataset"))
    gold = written(en.spans(docs).join(sets, "doc_id"), "gold")
    scores = None
    for name, rules in PREDICTORS.items():
        pred = en.spans(docs, rules).join(sets, "doc_id")
        for dataset in ("A", "B"):
            one = en.span_f1(gold.where(F.col("dataset") == dataset), pred.where(F.col("dataset") == dataset), by_label=False)
            one = one.select(F.lit(name).alias("model"), F.lit(dataset).alias("dataset"), "f1")
            scores = one if scores is None else scores.unionAll(one)
    return en.gain(written(scores, "scores"), "weak")


BASKET = ca.general_bound(4.0, 1e-6, math.sqrt(8), 1.0, 8, allow_large_epsilon=True)


@query(f"""WITH b AS (SELECT DISTINCT l_orderkey, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey),
k AS (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {int_sql('cap', "l_orderkey || '|' || p_brand")}, p_brand) AS r FROM b),
v AS (SELECT p_brand AS word, count(*) AS votes FROM k WHERE r <= 8 GROUP BY 1)
SELECT word, round(votes + 4.0 * {z_sql('word')}, 6) AS noisy FROM v WHERE votes + 4.0 * {z_sql('word')} >= {BASKET.threshold!r}""")
def orders_dp_brand_histogram(spark, d):
    """Orders as units, brands as items; at most 8 brands of an order count, chosen by a keyed hash."""
    b = table(spark, d, "lineitem").join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "p_brand").distinct()
    order = keyed_integer(KEY, "cap", F.col("l_orderkey"), F.col("p_brand"), mac="md5")
    units = b.groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.struct(order.alias("o"), "p_brand"))).alias("x"))
    ex = units.select(F.col("l_orderkey").cast("string").alias("example_id"), F.slice(F.col("x.p_brand"), 1, 8).alias("words"))
    how = hi.Contribution("presence", math.sqrt(8), 1.0)
    out = hi.release_histogram(ex, sigma=4.0, delta=1e-6, release_id=RELEASE, key=KEY, tuple_words=8, how=how, mac="md5", allow_large_epsilon=True)
    return out.df.select("word", F.round("noisy", 6).alias("noisy"))


@query(f"""WITH k AS (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY {int_sql('cap', 'event_id')}, event_id) AS r FROM events),
v AS (SELECT event_type AS word, count(*) AS votes FROM k WHERE r <= 20 GROUP BY 1) SELECT word, round(votes + 80.0 * {z_sql('word')}, 6) AS noisy FROM v""")
def events_dp_user_counts(spark, d):
    """Users as units: each adds at most 20 events, chosen by a keyed hash."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy(keyed_integer(KEY, "cap", F.col("event_id"), mac="md5"), "event_id")
    kept = table(spark, d, "events").withColumn("r", F.row_number().over(w)).where("r <= 20")
    votes = kept.groupBy(F.col("event_type").alias("word")).agg(F.count("*").alias("votes"))
    return hi.add_noise(votes, KEY, RELEASE, 80.0, mac="md5").select("word", F.round("noisy", 6).alias("noisy"))


@query(f"WITH c AS (SELECT conv_id, list_distinct(flatten(list({WORDS}))) AS w FROM conversations GROUP BY conv_id) SELECT word, count(*) AS votes FROM (SELECT unnest(w) AS word FROM c) GROUP BY word")
def votes_by_conversation(spark, d):
    """A conversation as the unit: one vote a word over all its turns."""
    w = table(spark, d, "conversations").select("conv_id", F.explode(split_words(F.col("text"))).alias("word")).distinct()
    return w.groupBy("word").agg(F.count("*").alias("votes"))


STRIPPED = "regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g')"
for _entity, _char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
    STRIPPED = f"replace({STRIPPED}, '{_entity}', '{_char}')"


@query(f"WITH t AS (SELECT page_id, trim(regexp_replace({STRIPPED}, '[ \t\n\v\f\r]+', ' ', 'g')) AS text FROM pages) SELECT page_id, CAST(len({WORDS}) AS INT) AS n, md5(array_to_string({WORDS}, ' ')) AS h FROM t")
def pages_text(spark, d):
    """Words of stripped pages: the third corpus."""
    w = table(spark, d, "pages").select("page_id", split_words(strip_html(F.col("html"))).alias("w"))
    return w.select("page_id", F.size("w").alias("n"), F.md5(F.array_join("w", " ")).alias("h"))


@query(f"""WITH {VOTES}, c AS (SELECT word, count(*) AS n FROM (SELECT unnest(words) AS word FROM ex) GROUP BY word), noisy AS (SELECT word, votes + 4.0 * {z_sql('word')} AS noisy FROM votes),
rel AS (SELECT word FROM noisy WHERE noisy >= {SCALED.threshold!r}) SELECT CAST(sum(votes) AS BIGINT) AS n_votes, CAST(sum(votes) FILTER (WHERE word IN (SELECT word FROM rel)) AS BIGINT) AS n_votes_covered,
CAST(sum(n) AS BIGINT) AS n_words, CAST(sum(n) FILTER (WHERE word IN (SELECT word FROM rel)) AS BIGINT) AS n_words_covered FROM votes JOIN c USING (word)""")
def vocab_coverage(spark, d):
    """How much of the votes and of the running words the released words cover."""
    ex = examples(spark, d)
    both = hi.sum_votes(ex).join(hi.sum_votes(ex, "count").withColumnRenamed("votes", "n"), "word")
    return vo.coverage(both, released(spark, d))


