"""Text, histograms, vocabularies, gradients, models, audits and tasks."""

import collections
import math
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from dpcorpus.functions import noise as nz
from dpcorpus.functions.text import build_examples, split_words, strip_html
from dpcorpus.lm import models as md
from dpcorpus.lm import optim as op
from dpcorpus.lm import trainer as tr
from dpcorpus.lm.count_lm import CountMaskedLM
from dpcorpus.operators import canaries as cn
from dpcorpus.operators import entities as en
from dpcorpus.operators import gradients as gr
from dpcorpus.operators import histogram as hi
from dpcorpus.operators import masking as mk
from dpcorpus.operators import vocab as vo
from dpcorpus.privacy import calibration as ca


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(1, ""), (2, "Word"), (3, " ".join(f"w{i % 7}" for i in range(9))), (4, None), (5, "Éa b-c, d_e 12"), (6, "x " * 17)]
    return spark.createDataFrame(rows, "doc_id bigint, text string")


def test_words_and_tuples(docs):
    words = {r["doc_id"]: r["w"] for r in docs.select("doc_id", split_words(F.col("text")).alias("w")).collect()}
    assert words[1] == [] and words[4] == [] and words[2] == ["word"] and words[5] == ["éa", "b", "c", "d", "e", "12"]
    ex = build_examples(docs, tuple_words=8)
    got = collections.defaultdict(list)
    for r in ex.orderBy("doc_id", "chunk_no").collect():
        assert 1 <= len(r["words"]) <= 8
        got[r["doc_id"]] += r["words"]
    assert got == {k: v for k, v in words.items() if v}
    flat = [w for k in sorted(words) for w in words[k]]
    cat = build_examples(docs, tuple_words=8, mode="concatenated").orderBy("chunk_no").collect()
    assert [w for r in cat for w in r["words"]] == flat and all(len(r["words"]) == 8 for r in cat[:-1])
    assert all(len(r["words"]) == 8 for r in build_examples(docs, tuple_words=8, tail="drop").collect())
    with pytest.raises(ValueError):
        build_examples(docs, tail="merge")


def test_html(spark):
    page = "<html><script>var x='<b>';</script><p>One &amp; <b>two</b></p><style>p{}</style></html>"
    assert spark.range(1).select(strip_html(F.lit(page)).alias("t")).first()["t"] == "One & two"


def test_sensitivity(spark):
    """One more tuple moves presence votes by at most 1 a word and the root of N in L2."""
    base = spark.createDataFrame([("a", ["x", "y", "y"]), ("b", ["x"])], "example_id string, words array<string>")
    more = base.unionAll(spark.createDataFrame([("v", ["x", "new1", "new2", "y"])], base.schema))
    a = {r["word"]: r["votes"] for r in hi.sum_votes(base).collect()}
    b = {r["word"]: r["votes"] for r in hi.sum_votes(more).collect()}
    diff = [b[w] - a.get(w, 0) for w in b]
    assert max(diff) == 1 and math.sqrt(sum(d * d for d in diff)) <= 2
    assert a == {"x": 2, "y": 1}


@pytest.mark.parametrize("kind", ["presence", "unit_l2", "count_clipped", "log_count"])
def test_contributions_stay_in_bounds(spark, kind):
    ex = spark.createDataFrame([("a", ["x"] * 9 + ["y"] * 2 + ["z"]), ("b", ["q"]), ("c", [])], "example_id string, words array<string>")
    how = hi.contribution(kind, 12, 2.0 if kind == "count_clipped" else None)
    assert hi.validate_contribution(ex, hi.weighted(ex, how), how).count() == 0
    stray = spark.createDataFrame([("b", "elsewhere", 1.0)], "example_id string, word string, weight double")
    assert hi.validate_contribution(ex, stray, how).count() == 1


def test_noise_is_one_draw_for_an_item(spark):
    votes = spark.range(4000).select(F.col("id").cast("string").alias("word"), F.lit(0).alias("votes"))
    a = {r["word"]: r["noisy"] for r in hi.add_noise(votes, "k", "r", 2.0).collect()}
    b = {r["word"]: r["noisy"] for r in hi.add_noise(votes.repartition(7), "k", "r", 2.0).collect()}
    assert a == b
    z = np.array(list(a.values())) / 2
    assert abs(z.mean()) < 4 / math.sqrt(len(z)) and abs(z.std() - 1) < 0.06
    other = hi.add_noise(votes, "k", "r2", 2.0).first()["noisy"]
    assert other != a[hi.add_noise(votes, "k", "r2", 2.0).first()["word"]]
    d = np.array([r["x"] for r in votes.select(nz.discrete_gaussian("k", "r", 3.0)("word").alias("x")).collect()])
    assert abs(d.mean()) < 0.25 and abs(d.std() - 3) < 0.2 and d.dtype == np.int64
    lap = np.array([r["x"] for r in votes.select(nz.keyed_laplace(F.col("word"), "k", "r", 3.0).alias("x")).collect()])
    assert abs(lap.std() - 3 * math.sqrt(2)) < 0.5


def test_release(spark, tmp_path):
    ex = spark.createDataFrame([(str(i), ["common", f"rare{i}"]) for i in range(300)], "example_id string, words array<string>")
    path, led = str(tmp_path / "release"), str(tmp_path / "ledger")
    go = lambda: hi.release_histogram(ex, sigma=4, delta=1e-6, release_id="r", key="k", path=path, ledger=led, tuple_words=2, allow_large_epsilon=True)
    out = go()
    rows = out.df.collect()
    assert [r["word"] for r in rows] == ["common"] and all(r["noisy"] >= out.threshold for r in rows)
    with pytest.raises(Exception, match="(?i)exist"):
        go()
    with pytest.raises(ValueError):
        hi.release_histogram(ex, sigma=4, delta=1e-6, release_id="r", noise="randn", tuple_words=2, allow_large_epsilon=True)
    assert spark.read.parquet(led).count() == 1


def test_a_distinguisher_stays_within_epsilon():
    """Empirical odds of a released fresh word stay below what delta allows."""
    g = ca.general_bound(3.0, 1e-2, 2.0, 1.0, 4, allow_large_epsilon=True)
    rng = np.random.default_rng(0)
    hits = ((1 + 3.0 * rng.standard_normal((40_000, 4))) >= g.threshold).any(1).mean()
    assert hits <= 1e-2


HIST = [("low", 5.0), ("lower", 2.0), ("newest", 6.0), ("widest", 3.0), ("new", 4.0)]


def brute_merges(rows, n, likelihood):
    words = [(vo.symbols(w), c) for w, c in rows]
    out = []
    for _ in range(n):
        parts, pairs = collections.Counter(), collections.Counter()
        for s, c in words:
            for x in s:
                parts[x] += c
            for p in zip(s, s[1:], strict=False):
                pairs[p] += c
        value = {p: c / (parts[p[0]] * parts[p[1]]) if likelihood else c for p, c in pairs.items() if c >= 2}
        if not value:
            break
        best = min(value, key=lambda p: (-value[p], p))
        out.append(best)
        joined = best[0] + best[1].removeprefix("##")
        for k, (s, c) in enumerate(words):
            m, i = [], 0
            while i < len(s):
                if tuple(s[i : i + 2]) == best:
                    m.append(joined)
                    i += 2
                else:
                    m.append(s[i])
                    i += 1
            words[k] = (m, c)
    return out


@pytest.mark.parametrize("score", ["likelihood", "count"])
def test_merge_trainer_trace(spark, score):
    hist, trace = spark.createDataFrame(HIST, "word string, noisy double"), []
    v = vo.merge_trainer(hist, 60, score=score, trace=trace)
    want = brute_merges(sorted(HIST), len(trace), score == "likelihood")
    assert [p for p, _ in trace] == want
    assert set("".join(v.pieces).replace("#", "")) <= set("".join(w for w, _ in HIST))


def test_threshold_trainer_and_tokenizer(spark):
    hist = spark.createDataFrame(HIST, "word string, noisy double")
    v = vo.threshold_trainer(hist, threshold=5.0)
    small = vo.threshold_trainer(hist, vocab_size=24)
    assert len(small) <= 24 or len(small) == len(vo.threshold_trainer(hist, threshold=1e9))
    by_id = {i: p for p, i in v.index.items()}
    for w, _ in HIST:
        assert "".join(by_id[i].removeprefix("##") for i in v.segment(w)) == w
    assert v.segment("zzz") == [v.index["[UNK]"]] and v.segment("") == [] and v.segment("l" * 101) == [v.index["[UNK]"]]
    ex = spark.createDataFrame([("e", ["low", "zzz", "new"])], "example_id string, words array<string>")
    assert vo.stats(vo.tokenize(ex, v), v).first()["n_unknown"] == 1


def test_threshold_trainer_is_the_same_above_the_driver_limit(spark, monkeypatch):
    rng = np.random.default_rng(5)
    made = {"".join(rng.choice(list("abcdé"), rng.integers(1, 9))) for _ in range(400)} | {"[UNK]", "##ab", "a" * 101}
    hist = spark.createDataFrame([(w, float(v)) for w, v in zip(sorted(made), rng.normal(20, 9, len(made)), strict=True)], "word string, noisy double").repartition(7)
    runs = [dict(threshold=t, rounds=r) for t in (30.0, 90.0) for r in (1, 2, 3)] + [dict(vocab_size=60, rounds=2)]
    driver = [vo.threshold_trainer(hist, **x).pieces for x in runs]
    monkeypatch.setattr(vo, "DRIVER_WORDS", 10)
    assert [vo.threshold_trainer(hist, **x).pieces for x in runs] == driver and len(set(driver)) == len(runs)
    # all of "aab" goes to itself, nothing is left for its prefixes
    few = spark.createDataFrame([(w, 50.0) for w in ("aab", *(f"x{i}" for i in range(10)))], "word string, noisy double")
    assert {"aab", "##ab"} <= set(vo.threshold_trainer(few, threshold=40.0, rounds=1).pieces) and "aa" not in vo.threshold_trainer(few, threshold=40.0, rounds=1).pieces


def test_clip_and_noise():
    g = np.array([[3.0, 4.0], [0.3, 0.4], [0.0, 0.0], [6.0, 8.0]])
    c = op.clip(g, 5.0)
    assert np.allclose(c[:3], g[:3]) and np.allclose(np.linalg.norm(c[3]), 5)
    plan = op.ShardPlan(4, 3, 2)
    assert plan.batch_size == 24 and plan.updates(9) == 4 and op.ShardPlan(256, 32, 32).batch_size == 262_144 and op.ShardPlan(256, 16, 32).batch_size == 131_072
    assert op.ShardPlan(256, 16, 32).updates(1_000_000) == 31_250
    zero = np.zeros(20_000)
    a = op.noisy_mean(zero, 10, op.Privacy(0.5, 1.0, "k", "per_shard"), plan, 0)
    b = op.noisy_mean(zero, 10, op.Privacy(0.5, plan.sigma(1.0), "k"), plan, 0)
    want = 0.5 * math.sqrt(8) / 10
    assert abs(a.std() / want - 1) < 0.03 and abs(b.std() / want - 1) < 0.03


def test_accumulator_resumes():
    acc, rng = op.Accumulator(3, 4), np.random.default_rng(1)
    gs = rng.standard_normal((6, 4))
    assert acc.add(gs[0]) is None and acc.add(gs[1]) is None
    again = op.Accumulator.from_state(acc.state_dict())
    assert np.allclose(again.add(gs[2]), gs[:3].mean(0)) and np.allclose(acc.add(gs[2]), gs[:3].mean(0)) and again.seen == 0


def test_optimizers():
    w, g = np.array([1.0, -2.0]), np.array([0.5, -0.1])
    assert np.allclose(op.SGD(0.1).step(w, g), w - 0.1 * g)
    assert np.allclose(op.Adam(0.1).step(w, g), w - 0.1 * np.sign(g), atol=1e-6)
    assert np.allclose(op.AdamW(0.1, 0.5).step(w, g), w - 0.1 * np.sign(g) - 0.05 * w, atol=1e-6)


def check_gradient(model, w, xs, places):
    losses, grads = model.loss_and_grads(w, xs)
    for i in places:
        e = np.zeros_like(w)
        e[i] = 1e-5
        up, down = model.loss_and_grads(w + e, xs)[0], model.loss_and_grads(w - e, xs)[0]
        assert np.allclose((up - down) / 2e-5, grads[:, i], atol=1e-5)


def test_gradients_by_finite_differences():
    rng = np.random.default_rng(2)
    m = md.SoftmaxClassifier(5, 3)
    xs = (rng.standard_normal((7, 5)), rng.integers(0, 3, 7))
    w = rng.standard_normal(m.dim)
    check_gradient(m, w, xs, range(m.dim))
    assert np.allclose(m.norms(w, xs), np.linalg.norm(m.loss_and_grads(w, xs)[1], axis=1))
    assert np.allclose(m.clipped_sum(w, xs, 0.3)[0], op.clip(m.loss_and_grads(w, xs)[1], 0.3).sum(0))
    texts = [([7, 4, 9, 10, 11, 4], [1, 5], [8, 12]), ([4], [0], [6]), ([6, 7], [], [])]
    for m in (md.LogLinearMaskedLM(13, 4), md.TinyEncoderMaskedLM(13, 4, 4)):
        w = m.init(3) + 0.1 * rng.standard_normal(m.dim)
        check_gradient(m, w, texts, rng.integers(0, m.dim, 60))


def test_training_lowers_loss_and_is_partition_free(spark, tmp_path):
    df = spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet").select("vec_id", F.col("embedding").cast("array<double>").alias("x"), F.col("label").alias("y"))
    model, plan = md.SoftmaxClassifier(64, 10), op.ShardPlan(4, 50, 1)
    more = dict(plan=plan, updates=4, n_examples=500, id_col="vec_id")
    a = tr.fit(df, model, tr.dense_examples, optimizer=op.AdamW(0.05), privacy=None, sampler="bins", **more)
    assert a.history[-1]["loss"] < a.history[0]["loss"] and math.isinf(a.epsilon)
    p = op.Privacy(0.5, 1.0, "k")
    b, c = (tr.fit(d, model, tr.dense_examples, optimizer=op.AdamW(0.05), privacy=p, **more) for d in (df, df.repartition(5)))
    assert np.allclose(b.weights, c.weights) and 0 < b.epsilon < 1000
    with pytest.raises(ValueError, match="Poisson"):
        tr.fit(df, model, tr.dense_examples, optimizer=op.AdamW(0.05), privacy=p, sampler="bins", **more)
    assert 0 < a.cost()["examples"] and a.cost()["updates"] == 4 and b.history_df(spark).count() == 4
    tr.save(b, spark, str(tmp_path / "m"))
    assert np.allclose(tr.load_weights(spark, str(tmp_path / "m")), b.weights)


def test_sampling_and_masks(spark):
    ids = spark.range(3000).select(F.col("id").cast("string").alias("example_id"))
    assert abs(mk.poisson(ids, 0.2, 1, "k").count() / 3000 - 0.2) < 0.04
    steps = [r["count"] for r in mk.shuffled(ids, 500, 0, "k").groupBy("step").count().collect()]
    assert sorted(steps) == [500] * 6
    tokens = spark.createDataFrame([("a", list(range(5, 405))), ("b", [])], "example_id string, ids array<int>")
    rows = {(r["example_id"], r["copy"]): r for r in mk.make_masked(tokens, 0.15, "k", 4, 500, copies=2).collect()}
    r = rows["a", 0]
    assert 30 < len(r["positions"]) < 90 and [p + 5 for p in r["positions"]] == r["targets"] and rows["b", 1]["positions"] == []
    assert rows["a", 0]["positions"] != rows["a", 1]["positions"]
    changed = [i for i, x in enumerate(r["ids"]) if x != i + 5]
    assert set(changed) <= set(r["positions"]) and sum(r["ids"][p] == 4 for p in r["positions"]) > 0.6 * len(r["positions"])


def test_shards_add_up(spark):
    g = gr.logistic_gradients(spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet"))
    s = g.withColumn("shard", gr.shard_of(F.col("vec_id"), 3, "k"))
    whole = {r["pos"]: r["total"] for r in gr.clipped_sum(g, 0.01).collect()}
    parts = collections.Counter()
    for r in gr.clipped_sum(s, 0.01, ["shard"]).collect():
        parts[r["pos"]] += r["total"]
    assert all(abs(whole[k] - parts[k]) < 1e-9 for k in whole)


def test_canaries(spark):
    assert cn.parse_pattern("HSHH") == [1] and cn.parse_pattern("HSSH") == [1, 2]
    with pytest.raises(ValueError):
        cn.parse_pattern("HH")
    words = spark.createDataFrame([(f"w{i}",) for i in range(50)], "word string")
    can = cn.make_canaries(spark, words, probs=(0.5,), key="k")
    ex = spark.createDataFrame([(str(i), [f"w{(i * j) % 50}" for j in range(i % 20)]) for i in range(200)], "example_id string, words array<string>")
    for how in ("insert", "overwrite"):
        for r in cn.inject(ex, can, "k", how, 16).collect():
            k = len(r["pieces"])
            assert r["words"][r["at"] : r["at"] + k] == r["pieces"] and len(r["words"]) <= 20 and r["p"] > 0
    low, high = cn.exposure_bounds(20_855)
    assert high == pytest.approx(14.348, abs=1e-3) and low == pytest.approx(1, abs=1e-3)


def test_every_drawn_canary_is_in_the_corpus(spark):
    words = spark.createDataFrame([(f"c{i}",) for i in range(5000)], "word string")
    can = cn.make_canaries(spark, words, probs=(0.3, 0.6), per_cell=2, key="k")
    ex = spark.createDataFrame([(str(i), [f"t{i}_{j}" for j in range(i % 70)]) for i in range(150)], "example_id string, words array<string>")
    drawn = cn.inject(ex, can, "k", tuple_words=64).collect()
    one = {r["example_id"]: r["words"] for r in drawn}
    corpus = {r["example_id"]: r for r in cn.inject_all(ex, can, "k", tuple_words=64).collect()}
    pieces = {r["canary_id"]: r["pieces"] for r in can.collect()}
    found = collections.Counter()
    for e, r in corpus.items():
        ids, w = [x["canary_id"] for x in drawn if x["example_id"] == e], r["words"]
        assert sorted(ids) == r["canary_ids"]
        for c in ids:
            assert sum(w[a : a + len(pieces[c])] == pieces[c] for a in range(len(w))) == 1
            found[c] += 1
        text, n = [x for x in w if x[0] == "t"], int(e) % 70
        k = sum(len(pieces[c]) for c in ids)
        assert text == [f"t{e}_{j}" for j in range(min(n, 64 - k) if ids else n)] and len(w) == len(text) + k
        if len(ids) == 1:
            assert w == one[e]
    assert sum(len(r["canary_ids"]) for r in corpus.values()) == len(drawn) > 2 * len(corpus)
    assert dict(found) == {r["canary_id"]: r["occurrences"] for r in cn.corpus_occurrences(cn.inject_all(ex, can, "k", tuple_words=64)).collect()}
    with pytest.raises(Exception, match="canaries of over 8 words"):
        cn.inject_all(ex, can, "k", tuple_words=8).collect()


def test_exposure_grows_with_occurrences_and_is_lower_in_private(spark):
    rng = np.random.default_rng(4)
    vocab = [f"v{i}" for i in range(300)]
    rows = [(str(i), [vocab[j] for j in rng.integers(0, 300, 30)]) for i in range(400)]
    words = spark.createDataFrame([(w,) for w in vocab], "word string")
    contexts, bits = spark.createDataFrame([("c", "v1", "v3", "v2")], "context string, left string, right string, secret string"), {}
    for n in (0, 4, 60):
        corpus = rows + [(f"x{i}", ["v9", "v1", "v2", "v3", "v8"]) for i in range(n)]
        ex = spark.createDataFrame(corpus, "example_id string, words array<string>")
        for name, lm in (("plain", CountMaskedLM.fit(ex, words)), ("private", CountMaskedLM.fit_private(ex, words, 3.0, 1e-3, "k", "r", 32)[0])):
            rank = lm.ranks(contexts, 300).first()["secret_rank"]
            assert 1 <= rank <= 300
            bits[name, n] = math.log2(300) - math.log2(rank)
    assert bits["plain", 60] == pytest.approx(math.log2(300)) and bits["plain", 4] >= bits["plain", 0]
    assert bits["private", 4] < bits["plain", 4] and bits["private", 60] > bits["private", 0]


def test_rank_ties(spark):
    lm = CountMaskedLM(spark.createDataFrame([("l", "a", 3.0), ("l", "b", 3.0), ("l", "c", 1.0)], "a string, b string, n double"), spark.createDataFrame([(w,) for w in "abcdefgh"], "word string"))
    ctx = spark.createDataFrame([(1, "l", None, "b"), (2, "l", None, "h"), (3, "l", None, "c")], "context int, left string, right string, secret string")
    got = {t: {r["context"]: r["secret_rank"] for r in lm.ranks(ctx, 8, t).collect()} for t in ("min", "mid", "max")}
    assert got == {"min": {1: 1, 2: 4, 3: 3}, "mid": {1: 1.5, 2: 6, 3: 3}, "max": {1: 2, 2: 8, 3: 3}}


def test_entities_and_f1(spark):
    text = "mail bob@ex.org or 10.0.0.1 , 10.0.0.1 card 1234567890123456 hex deadbeefdeadbeef end"
    df = spark.createDataFrame([(1, text), (2, ""), (3, None)], "doc_id bigint, text string")
    s = en.spans(df)
    assert {(text[r["start"] : r["end"]], r["label"]) for r in s.collect()} == {("bob@ex.org", "contact"), ("10.0.0.1", "network"), ("1234567890123456", "identifier"), ("deadbeefdeadbeef", "identifier")}
    tags = en.to_bio(df, s)
    assert [r["word"] for r in tags.where("tag LIKE 'B-%'").orderBy("pos").collect()] == ["bob@ex.org", "10.0.0.1", "10.0.0.1", "1234567890123456", "deadbeefdeadbeef"]
    assert en.from_bio(tags).count() == 5
    gold = spark.createDataFrame([(1, 0, 5, "x"), (1, 10, 15, "x"), (1, 20, 25, "y")], "doc_id bigint, start int, end int, label string")
    pred = spark.createDataFrame([(1, 0, 5, "x"), (1, 12, 18, "x"), (1, 20, 25, "x")], gold.schema)
    strict = en.span_f1(gold, pred, by_label=False).first()
    assert (strict["tp"], strict["n_gold"], strict["n_pred"], strict["f1"]) == (1, 3, 3, pytest.approx(1 / 3, abs=1e-6))
    assert en.span_f1(gold, pred, "relaxed", by_label=False).first()["tp"] == 2
    assert en.macro_f1(en.span_f1(gold, pred)).first()["f1"] == pytest.approx(0.2, abs=1e-6)


def test_folds_and_splits(spark):
    ids = spark.range(2000).withColumnRenamed("id", "doc_id")
    folds = {r["fold"]: r["count"] for r in en.kfold(ids, 5, "k").groupBy("fold").count().collect()}
    assert set(folds) == {1, 2, 3, 4, 5} and sum(folds.values()) == 2000
    assert abs(en.fixed_split(ids, 0.592, "k").where("split = 'train'").count() / 2000 - 0.592) < 0.04


def test_histogram_distinguisher(spark):
    """A weak release shows the extra tuple; a calibrated one stays below its epsilon."""
    from dpcorpus.operators import audit

    extra = [f"w{i}" for i in range(8)]
    votes = {w: 20 for w in extra[:4]}
    weak = audit.histogram_distinguisher(spark, votes, extra, 0.2, 0.5, 1000, "k")
    assert audit.empirical_epsilon(weak, 1e-3, cut=8) > 2
    g = ca.general_bound(12.0, 1e-3, math.sqrt(8), 1.0, 8, allow_large_epsilon=True)
    fair = audit.histogram_distinguisher(spark, votes, extra, g.sigma, g.threshold, 1000, "k")
    assert audit.empirical_epsilon(fair, 1e-3) <= g.epsilon


def test_factored_norms_equal_built_gradients(monkeypatch):
    """Clipped sums without a gradient for each example, in one run of places or in several."""
    rng = np.random.default_rng(1)
    xs = []
    for _ in range(9):
        ids = rng.integers(5, 40, rng.integers(1, 30)).tolist()
        at = sorted(rng.choice(len(ids), min(len(ids), int(rng.integers(0, 5))), replace=False).tolist())
        xs.append((ids, at, rng.integers(0, 40, len(at)).tolist()))
    for m in (md.LogLinearMaskedLM(40, 6), md.TinyEncoderMaskedLM(40, 6, max_len=12)):
        w = m.init(2) + 0.1 * rng.standard_normal(m.dim)
        losses, grads = m.loss_and_grads(w, xs)
        for held in (4_000_000, 100):
            monkeypatch.setattr(md, "HELD", held)
            for c in (None, 0.3, 0.01):
                total, found = m.clipped_sum(w, xs, c)
                assert np.allclose(total, (grads if c is None else op.clip(grads, c)).sum(0), atol=1e-12) and np.allclose(found, losses)


def test_shards_draw_on_executors(spark, monkeypatch):
    """Drawn by block on executors: one draw for each shard, pass and block, the same under any block order."""
    monkeypatch.setattr(tr, "BLOCK", 10)
    p, plan = op.Privacy(0.5, 1.0, "k", "per_shard"), op.ShardPlan(3, 1, 2)
    z = tr.shard_noise(spark, 25, p, plan, 7)
    want = np.concatenate([sum(op.noise(min(10, 25 - 10 * k), "k", "shard", 7, t, s, k) for t in range(2) for s in range(3)) for k in range(3)])
    assert np.allclose(z, want)
    many = tr.shard_noise(spark, 4000, p, op.ShardPlan(8, 1, 2), 1)
    assert abs(many.std() / 4 - 1) < 0.06


def test_secret_ranks_against_brute_force(spark):
    m = md.LogLinearMaskedLM(30, 4)
    w = m.init(5) + 0.3 * np.random.default_rng(0).standard_normal(m.dim)
    rows = [(1, [6, 7, 8, 9], 2), (1, [8, 6, 7], 0), (2, [10, 11], 1)]
    got = [r["secret_rank"] for r in tr.secret_ranks(spark.createDataFrame(rows, "canary_id int, ids array<int>, at int").coalesce(1), m, w).collect()]
    for (_, ids, at), rank in zip(rows, got, strict=True):
        e, o, b = m.parts(w)
        near = [x for i, x in enumerate(ids) if i != at and abs(i - at) <= 3]
        z = o @ e[near].mean(0) + b
        assert rank == sorted(z, reverse=True).index(z[ids[at]]) + 1


def test_masked_loss(spark):
    m = md.LogLinearMaskedLM(30, 4)
    w = m.init(5) + 0.3 * np.random.default_rng(0).standard_normal(m.dim)
    xs = [([6, 4, 8, 9], [1], [7]), ([4, 6, 4], [0, 2], [8, 9]), ([5], [], [])]
    df = spark.createDataFrame(xs, "ids array<int>, positions array<int>, targets array<int>")
    row = tr.masked_loss(df, m, w).first()
    losses = [-math.log(md.softmax(m.scores(w, ids, at))[t]) for ids, pos, ts in xs for at, t in zip(pos, ts, strict=True)]
    assert row["n"] == 3 and row["mean_loss"] == pytest.approx(sum(losses) / 3) and row["perplexity"] == pytest.approx(math.exp(sum(losses) / 3))


def test_injected_places_hold_the_canary(spark):
    from dpcorpus.plans import experiments as xp

    tokens = spark.createDataFrame([(str(i), list(range(5, 15))) for i in range(40)], "example_id string, words array<int>")
    pieces = spark.range(20, 60).select(F.col("id").cast("int").alias("word"))
    can = cn.make_canaries(spark, pieces, ("HS", "HSSH"), (0.5,), key="k")
    corpus = cn.inject_all(tokens, can, "k", 1 << 20)
    rows = xp.injected_places(corpus, can).join(can.select("canary_id", "pieces", "secret_pos"), "canary_id").collect()
    assert len(rows) == cn.corpus_occurrences(corpus).agg(F.sum("occurrences")).first()[0] > 30
    for r in rows:
        assert r["ids"][r["at"]] == r["pieces"][r["secret_pos"]] and r["ids"][r["at"] - r["secret_pos"] :][: len(r["pieces"])] == r["pieces"]


def test_earlier_mechanisms_differ(spark):
    ex = build_examples(spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text"), tuple_words=32)
    one, two = (hi.release_histogram(ex, sigma=0, delta=1e-4, epsilon=40.0, mechanism=m, release_id="r", key="k", tuple_words=32, cap=4) for m in ("stability", "laplace_threshold"))
    a, b = ({r["word"]: r["noisy"] for r in x.df.collect()} for x in (one, two))
    assert one.threshold != two.threshold and a and b and not set(a.items()) & set(b.items())
    short = hi.capped(ex, 4, "k")
    assert short.where(F.size("words") > 4).count() == 0 and short.join(ex.withColumnRenamed("words", "all"), "example_id").where(F.size(F.array_except("words", "all")) > 0).count() == 0


def test_private_stage_epsilon_and_loss_follow_the_noise(spark):
    """The sweep's directions: epsilon falls with noise, the loss does not."""
    from dpcorpus.plans import experiments as xp

    rows = xp.sweep(spark, "/root/testdata/sf0.001", "noise", [0.5, 8.0]).orderBy("value").collect()
    assert 0 < rows[1]["epsilon"] < rows[0]["epsilon"] < math.inf and rows[0]["loss"] < rows[1]["loss"]
    assert all(0 <= r[c] <= 1 for r in rows for c in ("f1", "token_f1"))


def test_each_stage_covers_its_examples_with_snapshots_and_one_ledger(spark, monkeypatch, tmp_path):
    from dpcorpus.plans import experiments as xp
    from dpcorpus.privacy import ledger as le

    seen, whole = [], xp.tr.partial_sums
    monkeypatch.setattr(xp.tr, "partial_sums", lambda rows, *a: seen.append((out := whole(rows, *a))[2]) or out)
    cfg = xp.replace(xp.MODELS[-1], plan=op.ShardPlan(4, 16, 2))
    t = xp.three_stage(spark, "/root/testdata/sf0.001", cfg, str(tmp_path))
    (_, n, u), (_, m, v) = t.stages
    batch = cfg.plan.batch_size
    assert u == math.ceil(n / batch) > 2 and v == math.ceil(m / batch) > 2 and len(seen) == u + v
    assert sum(seen[:u]) >= n and sum(seen[u:]) > 0.8 * m and 0 < t.loss < math.inf
    assert np.allclose(tr.load_weights(spark, f"{tmp_path}/domain"), t.weights) and not np.allclose(tr.load_weights(spark, f"{tmp_path}/public"), t.weights)
    total = le.total(t.ledger).first()
    assert total["n_charges"] == 2 and total["epsilon"] == pytest.approx(t.epsilon_vocabulary + t.epsilon_training)


def test_exposure_of_trained_models(spark):
    """What a plain model learns of frequent canaries shows in bits; the private model stays near chance."""
    from dpcorpus.plans import experiments as xp

    out = xp.trained_exposure(spark, "/root/testdata/sf0.001", ("HSH",), (0.3,), (128,), (10, 60), 2).collect()
    got = {(r["model"], r["steps"], r["p"]): r["bits"] for r in out}
    assert got["plain", 60, 0.3] > got["plain", 10, 0.3] and got["plain", 60, 0.3] > got["private", 60, 0.3] + 1
    assert got["plain", 60, 0.3] > got["plain", 60, 0.0] + 1


def test_spans_of_predicted_words_against_sql(spark):
    """Strict span F1 from word labels, recomputed in SQL."""
    import duckdb

    rng = np.random.default_rng(3)
    sides = [[(int(d), int(p), "ab"[rng.integers(2)]) for d in range(20) for p in range(30) if rng.random() < 0.4] for _ in range(2)]
    gold, pred = (en.runs_of(spark.createDataFrame(x, "doc_id bigint, pos int, label string")) for x in sides)
    got = en.span_f1(gold, pred, by_label=False).first()
    con = duckdb.connect()
    for name, x in zip(("g", "p"), sides, strict=True):
        con.sql(f"CREATE TABLE {name}0 (d INT, pos INT, label TEXT)")
        con.executemany(f"INSERT INTO {name}0 VALUES (?, ?, ?)", x)
        con.sql(f"CREATE VIEW {name} AS SELECT d, label, min(pos) AS a, max(pos) AS b FROM (SELECT *, pos - row_number() OVER (PARTITION BY d, label ORDER BY pos) AS run FROM {name}0) GROUP BY d, label, run")
    tp, n, m = con.sql("SELECT (SELECT count(*) FROM g JOIN p USING (d, label, a, b)), (SELECT count(*) FROM g), (SELECT count(*) FROM p)").fetchall()[0]
    assert (got["tp"], got["n_gold"], got["n_pred"]) == (tp, n, m) and got["f1"] == pytest.approx(2 * tp / (n + m), abs=1e-6)
    folds = en.fold_summary(spark.createDataFrame([("m", 0.2), ("m", 0.4)], "model string, f1 double"), ["model"]).first()
    assert folds["mean_f1"] == pytest.approx(0.3) and folds["sd_f1"] == pytest.approx(0.1 * 2**0.5)


def test_an_update_reads_its_own_rows(spark):
    """Rows are read once for each draw, not once an update, and draws and sums are those of Bernoulli trials and of a frame."""
    n, q, updates = 400, 0.1, 200
    hits = np.array([[s in set(tr.drawn_steps(str(i), q, updates, "k", "poisson", 1)) for s in range(updates)] for i in range(n)])
    mean, error = hits.mean(), math.sqrt(q * (1 - q) / (n * updates))
    assert abs(mean - q) < 4 * error and hits.mean(0).std() == pytest.approx(math.sqrt(q * (1 - q) / n), rel=0.2)
    assert abs((hits[:, 1:] & hits[:, :-1]).mean() - q * q) < 4 * q / math.sqrt(n * updates)
    assert list(tr.drawn_steps("a", 1.0, 3, "k", "poisson", 1)) == [0, 1, 2] and not list(tr.drawn_steps("a", 0.0, 3, "k", "poisson", 1))
    read = spark.sparkContext.accumulator(0)
    df = spark.range(n).select("id", F.array(F.rand(3), F.rand(4)).alias("x"), (F.col("id") % 3).cast("int").alias("y")).localCheckpoint()

    def reader(batch):
        read.add(len(batch))
        return tr.dense_examples(batch)

    model = md.SoftmaxClassifier(2, 3)
    run = tr.fit(df, model, reader, plan=op.ShardPlan(2, 10, 2), updates=30, optimizer=op.SGD(0.1), privacy=None, n_examples=n, id_col="id", sampler="bins", key="b")
    assert read.value == sum(h["examples"] for h in run.history) == 3 * n
    want, w = df.toPandas(), model.init()
    for step in range(30):
        mine = want[[step in set(tr.drawn_steps(str(i), 0, 30, "b", "bins", 10)) for i in want["id"]]]
        seen = {r["id"] for r in tr.rows_of_step(df, "id", 0.1, step, "b", "bins", 10).collect()} if step in (0, 17) else set(mine["id"])
        assert seen == set(mine["id"])
        w = w - 0.1 * model.clipped_sum(w, (np.array(mine["x"].tolist()), mine["y"].to_numpy()), None)[0] / len(mine)
    assert np.allclose(w, run.weights)


def test_masks_are_drawn_once(spark):
    from dpcorpus.operators import masking as mk

    rows = mk.make_masked(spark.createDataFrame([("a", list(range(5, 40)))], "example_id string, ids array<int>"), 0.2, "k", 4, 60).where(F.size("positions") > 0)
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert rows.count() == 1 and plan.count("k, mask") <= 1


def test_pairs_beside_hints_score_as_all_pairs(spark):
    from dpcorpus.lm.count_lm import CountMaskedLM, contexts_of, hint_items, pair_items

    rng = np.random.default_rng(6)
    ex = spark.createDataFrame([(str(i), [f"w{x}" for x in rng.integers(0, 9, rng.integers(0, 30))]) for i in range(60)], "example_id string, words array<string>")
    words = spark.createDataFrame([(f"w{i}",) for i in range(9)], "word string")
    at = contexts_of(cn.make_canaries(spark, words, ("HS", "HSH"), (0.1,), key="k"))
    items = hint_items(ex, at)
    assert 0 < hi.sum_votes(items).count() < hi.sum_votes(pair_items(ex)).count()
    more = (words, 0.5, 1e-2, "k", "r", 30)
    for part, whole in ((CountMaskedLM.fit_items(items, words), CountMaskedLM.fit(ex, words)), (CountMaskedLM.fit_private_items(items, *more)[0], CountMaskedLM.fit_private(ex, *more)[0])):
        a, b = (sorted(map(tuple, lm.scores(at).collect())) for lm in (part, whole))
        assert a == b and a


def test_masks_by_batch_are_those_of_the_columns(spark):
    """The draws of a batch equal the keyed columns place by place, and none of them is left in the plan."""
    from dpcorpus.functions.noise import keyed_integer, keyed_uniform

    rng = np.random.default_rng(3)
    data = [(f"{i}:ä", rng.integers(5, 90, n).tolist()) for i, n in enumerate([0, 1, 7, 60, 130])] + [(None, [5, 6, 7, 8] * 9), ("none", None)]
    tokens = spark.createDataFrame(data, "example_id string, ids array<int>")
    for mac in ("sha256", "md5"):
        got = mk.make_masked(tokens, 0.3, "k", 4, 90, copies=2, mac=mac)
        assert "sha2" not in got._jdf.queryExecution().optimizedPlan().toString()
        of = [F.col("example_id"), F.col("copy")]
        df = tokens.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).withColumn("positions", mk.mask_draws(F.col("ids"), *of, 0.3, "k", mac))
        df = df.withColumn("targets", F.transform("positions", lambda i: F.col("ids")[i]))
        how = lambda i: keyed_uniform("k", "how", *of, i, mac=mac)  # noqa: B023, E731
        other = lambda i: (F.pmod(keyed_integer("k", "swap", *of, i, mac=mac), F.lit(85)) + 5).cast("int")  # noqa: B023, E731
        new = F.transform("ids", lambda x, i: F.when(~F.array_contains("positions", i), x).when(how(i) < 0.1, x).when(how(i) < 0.1 + 0.1, other(i)).otherwise(F.lit(4)))
        want = df.select("example_id", "copy", new.alias("ids"), "positions", "targets")
        assert sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))


def test_plain_sums_need_no_norms(monkeypatch):
    m = md.LogLinearMaskedLM(40, 6)
    xs = [([5, 4, 7, 8], [1], [6]), ([9, 4], [1], [7]), ([5], [], [])]
    w = m.init(2)
    want = m.loss_and_grads(w, xs)[1].sum(0)
    monkeypatch.setattr(md, "_outer_norms", None)
    monkeypatch.setattr(md, "_row_norms", None)
    assert np.allclose(m.clipped_sum(w, xs, None)[0], want, atol=1e-12)


def test_single_precision_keeps_gradients_and_the_clip_norm():
    """Rows over the pieces in single precision: sums and losses agree with double ones, no clipped gradient exceeds its norm, large logits are shifted."""
    rng = np.random.default_rng(8)
    xs = [(ids := rng.integers(5, 300, 30).tolist(), sorted(rng.choice(30, 5, replace=False).tolist()), ids[:5]) for _ in range(12)]
    a, b = md.LogLinearMaskedLM(300, 8), md.LogLinearMaskedLM(300, 8, single=True)
    for scale in (0.3, 3.0, 40.0):
        w = a.init(1) + scale * rng.standard_normal(a.dim)
        for c in (None, 0.2):
            (want, losses), (got, found) = a.clipped_sum(w, xs, c), b.clipped_sum(w.astype(np.float32), xs, c)
            assert np.isfinite(got).all() and np.linalg.norm(got - want) < 1e-3 * np.linalg.norm(want) and np.allclose(found, losses, rtol=1e-3)
        assert all(np.linalg.norm(b.clipped_sum(w.astype(np.float32), [x], 0.2)[0]) <= 0.2 for x in xs)


def test_updates_travel_in_single_precision(spark):
    """A run of a single model gets single vectors from its share of tasks and ends where the double one does."""
    rng = np.random.default_rng(9)
    data = [(str(i), rng.integers(5, 60, 12).tolist(), [1, 7], rng.integers(5, 60, 2).tolist()) for i in range(200)]
    df = spark.createDataFrame(data, "example_id string, ids array<int>, positions array<int>, targets array<int>")
    more = dict(plan=op.ShardPlan(4, 64, 1), updates=5, n_examples=200, key="s", sampler="bins")
    runs = [tr.fit(df, md.LogLinearMaskedLM(60, 4, single=x), tr.masked_examples, optimizer=op.SGD(0.5), privacy=None, share=0.5 if x else 1.0, **more) for x in (False, True)]
    assert np.allclose(runs[0].weights, runs[1].weights, atol=1e-5) and runs[0].history[-1]["loss"] == pytest.approx(runs[1].history[-1]["loss"], rel=1e-5)
    m = md.LogLinearMaskedLM(60, 4, single=True)
    found = []
    rows = tr.Dealt(df, "example_id", 1, 2, lambda x: [0])
    whole, rows.sums = rows.sums, lambda run: found.extend(whole(run)) or found
    total, loss, n = tr.partial_sums(rows, m, m.init(), tr.masked_examples, 0.1)
    assert n == 200 and total.dtype == float and [g.dtype for g, _, _ in found] == [np.float32] * 2
    got, want = (tr.masked_loss(df, md.LogLinearMaskedLM(60, 4, single=x), runs[0].weights).first() for x in (True, False))
    assert got["n"] == want["n"] == 400 and got["mean_loss"] == pytest.approx(want["mean_loss"], rel=1e-5) and got["accuracy"] == want["accuracy"]


def test_points_of_a_sweep_train_at_one_time(spark, monkeypatch):
    """Points, models and domains meet at a barrier, which calls one after another would never pass; rows keep their order."""
    import threading
    from types import SimpleNamespace

    from dpcorpus.plans import experiments as xp

    def stubs(parties):
        met = threading.Barrier(parties, timeout=60)
        t = SimpleNamespace(stages=(("domain", 1, 1),), epsilon_training=1.0, epsilon_vocabulary=1.0, loss=1.0, vocab=[])
        monkeypatch.setattr(xp, "tagged_documents", lambda *a: spark.range(1).selectExpr("'en' AS lang", "'train' AS split"))
        monkeypatch.setattr(xp, "prepare", lambda *a: None)
        monkeypatch.setattr(xp, "scored", lambda *a: (0.0, 0.0))
        monkeypatch.setattr(xp, "finish", lambda *a, **b: met.wait() >= 0 and t)

    stubs(3)
    assert [r["value"] for r in xp.sweep(spark, "", "noise", (8.0, 1.0, 2.0)).collect()] == [8.0, 1.0, 2.0]
    stubs(5)
    assert [r["model"] for r in xp.model_grid(spark, "").collect()] == [m.name for m in xp.MODELS for _ in xp.SETS]
    stubs(2)
    assert [r["domain"] for r in xp.other_domains(spark, "").collect()] == ["conversations", "pages"]


def test_shares_of_one_call_equal_double_ones(monkeypatch):
    """Shares, their mix and their logarithms in single precision, at scores of hundreds too; without the library sums are the same."""
    from dpcorpus.lm import fused

    rng = np.random.default_rng(3)
    for scale in (1.0, 100.0):
        h, w, o = (scale**0.5 * rng.standard_normal(s).astype(np.float32) for s in ((7, 5), (5, 90), (90, 4)))
        z = h.astype(float) @ w.astype(float)
        z -= z.max(1)[:, None]
        log = z - np.log(np.exp(z).sum(1))[:, None]
        p, logs = np.empty((7, 90), np.float32), np.empty((7, 90), np.float32)
        mixed = fused.softmax_mix(h, w, o, p)
        fused.log_softmax(h, w, logs)
        assert np.allclose(p, np.exp(log), atol=2e-4) and np.allclose(mixed, np.exp(log) @ o, atol=5e-3) and np.allclose(logs, log, rtol=1e-4, atol=1e-4)
    m = md.LogLinearMaskedLM(300, 8, single=True)
    xs = [(ids := rng.integers(5, 300, 30).tolist(), [1, 9, 20], ids[:3]) for _ in range(6)]
    w = (m.init(1) + 0.3 * rng.standard_normal(m.dim)).astype(np.float32)
    calls, whole = [], fused.softmax_mix
    monkeypatch.setattr(fused, "softmax_mix", lambda *a: calls.append(1) or whole(*a))
    first, logs = [m.clipped_sum(w, xs, c) for c in (None, 0.2)], np.concatenate([x.copy() for x, _ in m.log_shares(w, xs)])
    assert calls
    monkeypatch.setattr(fused, "graph", lambda _: None)
    for (total, losses), c in zip(first, (None, 0.2), strict=True):
        want, same = m.clipped_sum(w, xs, c)
        assert np.allclose(total, want, atol=1e-5) and np.allclose(losses, same, rtol=1e-5)
    assert np.allclose(logs, np.concatenate([x.copy() for x, _ in m.log_shares(w, xs)]), atol=1e-5)


def test_updates_keep_their_numbers_in_place():
    """Moments in place and noise drawn ahead give the digits of the formulas."""
    rng = np.random.default_rng(4)
    w, m, v, kept = rng.standard_normal(50), 0.0, 0.0, []
    for decay in (0.0, 0.1):
        x, a, m, v = w.copy(), op.AdamW(0.1, decay), 0.0, 0.0
        for t in range(1, 5):
            g = rng.standard_normal(50)
            m, v, before = 0.9 * m + (1 - 0.9) * g, 0.999 * v + (1 - 0.999) * g * g, g.copy()
            want = x - 0.1 * (m / (1 - 0.9**t) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8) + decay * x)
            kept.append(x)
            old = x.copy()
            x = a.step(x, g)
            assert np.allclose(x, want, rtol=1e-13, atol=1e-14) and (g == before).all() and (kept[-1] == old).all()
    p, plan = op.Privacy(0.5, 2.0, "k"), op.ShardPlan(2, 4, 1)
    assert (op.noisy_mean(w, 8, p, plan, 3) == op.noisy_mean(w, 8, p, plan, 3, op.noise(50, "k", "central", 3))).all()


def test_points_that_differ_in_epochs_are_one_run(spark, monkeypatch):
    """One private run of the most epochs, with the weights, updates and epsilon that each point has by itself."""
    from dpcorpus.plans import experiments as xp

    rng = np.random.default_rng(10)
    data = [(str(i), rng.integers(5, 60, 12).tolist(), [1, 7], rng.integers(5, 60, 2).tolist()) for i in range(120)]
    df = spark.createDataFrame(data, "example_id string, ids array<int>, positions array<int>, targets array<int>").coalesce(2).cache()
    model = md.LogLinearMaskedLM(60, 4, single=True)
    base = xp.Prepared(["a"] * 60, 1.0, model, model.init(2), df, {"domain": df}, {"public": 120, "domain": 120}, {"public": 1})
    cfg, runs, seen, fit = replace(xp.MODELS[-1], plan=op.ShardPlan(2, 8, 2)), [], {}, tr.fit
    alone = [xp.finish(base, replace(cfg, epochs=e)) for e in (0.5, 2.0, 1.0)]
    monkeypatch.setattr(xp, "tagged_documents", lambda *a: spark.range(1).selectExpr("'en' AS lang", "'train' AS split"))
    monkeypatch.setattr(xp, "prepare", lambda *a: base)
    monkeypatch.setattr(xp, "scored", lambda _train, _test, t, _work, name: seen.update({name: t}) or (0.0, 0.0))
    monkeypatch.setattr(tr, "fit", lambda *a, **b: runs.append(b["updates"]) or fit(*a, **b))
    rows = xp.sweep(spark, "", "epochs", (0.5, 2.0, 1.0), cfg).collect()
    assert runs == [8] and [r["value"] for r in rows] == [0.5, 2.0, 1.0] and [r["updates"] for r in rows] == [2, 8, 4]
    for r, t, name in zip(rows, alone, ("epochs-0.5", "epochs-2.0", "epochs-1.0"), strict=True):
        assert np.allclose(seen[name].weights, t.weights, atol=1e-5) and seen[name].costs["domain"]["updates"] == t.costs["domain"]["updates"]
        assert (r["epsilon"], r["updates"]) == (t.epsilon_training, t.stages[-1][2]) and r["loss"] == pytest.approx(t.loss, rel=1e-5)


def test_domains_are_dealt_to_all_cores(spark, monkeypatch):
    """Neither domain is held to a part of the cores, which would stand idle once the other has ended."""
    from types import SimpleNamespace

    from dpcorpus.plans import experiments as xp

    shares, t = [], SimpleNamespace(stages=(("domain", 1, 1),), epsilon_training=1.0, epsilon_vocabulary=1.0, loss=1.0, vocab=[])
    monkeypatch.setattr(xp, "three_stage", lambda spark, d, cfg, path=None, share=1.0: shares.append(share) or t)
    assert xp.other_domains(spark, "").count() == 2 and shares == [1.0, 1.0]


def _tagged(spark):
    """Texts with some entities, and a made-up model: rows (doc_id, words, tags), and what the tagger needs of a trained one."""
    from types import SimpleNamespace

    rng = np.random.default_rng(11)
    texts = []
    for i in range(60):
        words = [f"w{x}" if x % 9 else f"mail{x}@x" for x in rng.integers(0, 40, rng.integers(1, 30)).tolist()]
        texts.append((i, words, ["B-contact" if "@" in w else "I-network" if w == "w7" else "O" for w in words]))
    vocab = vo.Vocabulary([*"abcdefghijklmnopqrstuvwxyz0123456789", *[f"{vo.MARK}{x}" for x in "abcdefghijklmnopqrstuvwxyz0123456789"]])
    model = md.LogLinearMaskedLM(len(vocab), 3)
    return texts, spark.createDataFrame(texts, "doc_id bigint, words array<string>, tags array<string>"), SimpleNamespace(model=model, vocab=vocab, weights=model.init(1) * 5)


def test_the_tagger_is_fitted_on_every_word(spark, monkeypatch):
    """Weights of plain updates over dense rows of all words, in blocks of any size; predictions are theirs too."""
    import re

    from dpcorpus.plans import experiments as xp

    texts, df, t = _tagged(spark)
    labels, e = ["O", "contact", "network"], t.model.parts(t.weights)[0]

    def about(w):
        runs = re.findall(r"[^\W_]+", w.lower())
        cut = [p for r in runs for p in t.vocab.segment(r)]
        return e[cut].mean(0), [min(len(w), 40) / 40, sum(c.isdigit() for c in w) / len(w), len(cut) / 10, min(len(runs), 5) / 5]

    x, y, places = [], [], []
    for i, words, tags in texts:
        own = [about(w) for w in words]
        near = [np.zeros(3), *[v for v, _ in own], np.zeros(3)]
        x += [np.concatenate([near[j + 1], near[j], near[j + 2], own[j][1]]) for j in range(len(words))]
        y += [labels.index(tag[2:]) if tag != "O" else 0 for tag in tags]
        places += [(i, j) for j in range(len(words))]
    x, y = np.array(x), np.array(y)
    model, w, adam = md.SoftmaxClassifier(13, 3), np.zeros(42), op.AdamW(0.1, 0.0)
    by = np.where(y > 0, 1.0, 0.25)
    for _ in range(12):
        w = adam.step(w, (model.loss_and_grads(w, (x, y))[1] * by[:, None]).sum(0) / by.sum())
    for most, at_once, small in ((1 << 21, 1 << 15, 1 << 20), (50, 7, 0)):
        monkeypatch.setattr(xp.tg, "WORDS", most)
        monkeypatch.setattr(xp.tg, "SMALL", small)
        monkeypatch.setattr(xp.tg, "PLACES", at_once)
        assert np.allclose(xp.tagger(df, t, labels, steps=12)[1], w, atol=1e-4)
    p = model.logits(w, x).argmax(1)
    work = xp.Written(spark, "tagged")
    for side, got in zip((y, p), xp.tagged_words(df, t, model, w, labels, work, "found"), strict=True):
        want = sorted((*at, labels[c]) for at, c in zip(places, side, strict=True) if c)
        assert want and sorted(map(tuple, got.collect())) == want
    work.close()
    none = xp.tagger(df.limit(0), t, labels, steps=2)[1]
    assert not none.any()


def test_each_of_many_words_counts_in_an_update(spark, monkeypatch):
    """Of 200,000 words, one of a class that stands once: a plain step from zero holds the share of each class by weight."""
    from dpcorpus.plans import experiments as xp

    _, _, t = _tagged(spark)
    tag = F.when(F.col("id") == 0, "B-network").when(F.col("id") % 2 == 0, "B-contact").otherwise("O")
    df = spark.range(200_000).select(F.col("id").alias("doc_id"), F.array(F.lit("w7")).alias("words"), F.array(tag).alias("tags"))
    monkeypatch.setattr(xp, "AdamW", lambda *a: op.SGD(1.0))
    bias = xp.tagger(df, t, ["O", "contact", "network"], steps=1)[1].reshape(-1, 3)[-1]
    assert np.allclose(bias, np.array([25_000, 99_999, 1]) / 125_000 - 1 / 3, atol=1e-12)


def test_the_ablation_trains_at_one_time(spark, monkeypatch):
    """Both vocabularies meet at a barrier, then the four runs do; rows keep their order and each its vocabulary."""
    import threading
    from types import SimpleNamespace

    from dpcorpus.plans import experiments as xp

    two, four = threading.Barrier(2, timeout=60), threading.Barrier(4, timeout=60)

    def finish(base, cfg, **_):
        four.wait()
        assert base == cfg.private_vocabulary
        return SimpleNamespace(epsilon_training=cfg.noise_multiplier or 0.0, epsilon_vocabulary=1.0, loss=1.0, vocab=[])

    monkeypatch.setattr(xp, "tagged_documents", lambda *a: spark.range(1).selectExpr("'en' AS lang", "'train' AS split"))
    monkeypatch.setattr(xp, "prepare", lambda _spark, _d, cfg, *a: two.wait() >= 0 and cfg.private_vocabulary)
    monkeypatch.setattr(xp, "scored", lambda *a: (0.0, 0.0))
    monkeypatch.setattr(xp, "finish", finish)
    rows = xp.ablation_grid(spark, "").collect()
    assert [(r["private_vocabulary"], r["epsilon_t"]) for r in rows] == [(False, 0.0), (False, 2.72), (True, 0.0), (True, 2.72)]
