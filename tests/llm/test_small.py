"""Each operator against a brute-force version on small tables with awkward rows."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from dpcorpus.llm import decontaminate, host_rules, licenses, lines, lm_scores, ngram_join, packing, quality_pu, registry, sql, suffix_dedup, token_files
from dpcorpus.llm.common import Scratch, crc_of_id

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, words string, t1 string, sig int, __gone string"


def low(s):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in s or "")


def make(spark, rows):
    """Rows of (doc_id, text[, source]) with further columns whose names clash with the operators' own."""
    return spark.createDataFrame([(r[0], r[1], "en", r[2] if len(r) > 2 else "s", len(r[1] or ""), "x", "y", 7, "z") for r in rows], SCHEMA)


def corpus(seed=0, n=60):
    rng = random.Random(seed)
    vocab = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 7))) for _ in range(300)]
    shared = [" ".join(rng.choice(vocab) for _ in range(60)) for _ in range(3)]
    rows = []
    for i in range(n):
        ws = [rng.choice(vocab) for _ in range(rng.randint(0, 120))]
        kind = i % 6
        if kind == 1 and rows:
            text = rng.choice(rows)[1]
        elif kind == 2 and rows:
            base = (rng.choice(rows)[1] or "a b c").split(" ")
            for _ in range(max(1, len(base) // 60)):
                base[rng.randrange(len(base))] = rng.choice(vocab)
            text = " ".join(base)
        elif kind == 3:
            text = " ".join(ws) + "\n" + rng.choice(shared) + "\n" + " ".join(ws[:5]).upper()
        else:
            text = " ".join(ws)
        rows.append((i * 3, text))
    return rows + [(1000, None), (1001, ""), (1002, " \n\t"), (None, "null id " * 30), (7, "one"), (8, "ONE"), (11, "é ß Ünï — 日本 x y"), (11, "é ß Ünï — 日本 x y"), (10, "w " * 4000)]


def components(rows, k=5, percent=80):
    sets = []
    for _, t in rows:
        w = WORD.findall(low(t))
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set())
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and sets[b]:
                o = len(sets[a] & sets[b])
                if 100 * o >= percent * (len(sets[a]) + len(sets[b]) - o):
                    root[find(a)] = find(b)
    least = {}
    for i, (d, _) in enumerate(rows):
        r = find(i)
        if d is not None:
            least[r] = min(least.get(r, d), d)
    return [(d, len(sets[i]), least.get(find(i)) if sets[i] else d) for i, (d, _) in enumerate(rows)]


def order(rows):
    return sorted(rows, key=repr)


@pytest.mark.parametrize("seed", [0, 1])
def test_ngram_join(spark, seed):
    rows = corpus(seed)
    out = ngram_join.near_duplicates(make(spark, rows)).select("doc_id", "n_shingles", "component_id")
    assert order(map(tuple, out.collect())) == order(components(rows))


def test_ngram_join_pairs_left_after_the_leaders(spark):
    """A chain: neighbours link, the ends don't, so one leader is not enough."""
    base = [f"w{i}" for i in range(200)]
    rows = [(i, " ".join(base[i * 12 : i * 12 + 120])) for i in range(6)]
    out = ngram_join.near_duplicates(make(spark, rows)).select("doc_id", "n_shingles", "component_id")
    assert order(map(tuple, out.collect())) == order(components(rows))


def test_prefix_tree_finds_all_links():
    rng = np.random.default_rng(3)
    base = np.arange(100, dtype=np.uint64)
    sets = [np.unique(np.concatenate([rng.choice(base, 85, replace=False), rng.integers(1000, 2000, rng.integers(0, 30)).astype(np.uint64)])) for _ in range(80)]
    for percent in (50, 70, 80, 90):
        tree = ngram_join.PrefixTree(sets)
        for probe in sets[:20]:
            want = {i for i, s in enumerate(sets) if 100 * (o := len(np.intersect1d(s, probe))) >= percent * (len(s) + len(probe) - o)}
            assert set(tree.linked(probe, percent)) == want
            assert set(tree.linked(probe, percent, lambda i: i % 3 == 0)) == {i for i in want if i % 3}


def test_one_of_each(spark):
    rows = [(5, "a b c d e f"), (3, "a b c d e f"), (3, "a b c d e f"), (4, "other words here at all"), (6, None), (7, "")]
    out = ngram_join.one_of_each(make(spark, rows))
    assert order((r["doc_id"], r["text"]) for r in out.collect()) == order([(3, "a b c d e f"), (4, "other words here at all"), (6, None), (7, "")])
    assert out.columns == make(spark, rows).columns


def test_line_dedup(spark):
    rows = [(i, f"Common Line \nown {i}\n\n") for i in range(12)] + [(20, None), (21, "\tcommon line"), (22, "x\nx\nx"), (22, "x\nx\nx")]
    out = lines.drop_common_lines(make(spark, rows), min_docs=10)
    got = {(r["doc_id"], r["text"], r["n_lines"], r["n_dropped"]) for r in out.collect()}
    assert got == {*((i, f"own {i}\n\n", 4, 1) for i in range(12)), (20, "", 1, 0), (21, "", 1, 1), (22, "x\nx\nx", 3, 0)}
    assert out.count() == len(rows)


def test_line_runs_compact_and_find_first_sightings(spark):
    store = lines.LineRuns(spark, fanout=2)
    seen, first = set(), []
    for b in range(5):
        keys = [(k, k) for k in range(b * 3, b * 3 + 6)]
        found = store.dedup_batch(spark.createDataFrame(keys, "k1 bigint, k2 bigint"))
        got = {r["k1"] for r in found.collect()}
        assert got == {k for k, _ in keys} - seen
        seen |= {k for k, _ in keys}
        first += sorted(got)
    assert len(store.runs()) < 5 and sorted(first) == sorted(seen)
    want = collections.Counter(k for b in range(5) for k in range(b * 3, b * 3 + 6))
    for n in (1, 2, 3):
        assert {r["k1"] for r in store.common(n, Scratch(spark, "common"), "keys").collect()} == {k for k, c in want.items() if c >= n}
    store.close()
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("line_runs")]


def test_line_runs_are_joined_without_shuffle_or_sort(spark):
    store = lines.LineRuns(spark, fanout=3)
    for b in range(2):
        store.add(spark.createDataFrame([(k, k, 1) for k in range(b * 50, b * 50 + 100)], lines.ROWS))
    with lines._ordered_runs(spark):
        anti = store.unseen(spark.table(store.runs()[0]))._jdf.queryExecution().executedPlan().toString()
        merged = store._merged(store.runs())._jdf.queryExecution().executedPlan().toString()
    assert anti.count("LeftAnti") == 2 and "FullOuter" in merged
    assert not any(x in plan for plan in (anti, merged) for x in ("Exchange", "Sort ["))
    store.close()


def test_line_dedup_with_clashing_columns(spark):
    rows = [(i, f"same\nown {i}", 7, 8, "t") for i in range(10)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, n_lines int, n_dropped int, t1 string")
    out = lines.drop_common_lines(df, counts=False)
    assert out.columns == df.columns and sorted(map(tuple, out.collect())) == [(i, f"own {i}", 7, 8, "t") for i in range(10)]


def test_token_files(spark):
    from dpcorpus import _tokenizer_assets
    from tokenizers import Tokenizer

    rows = corpus(2) + [(2000, "a b  c \n d <|endoftext|> e"), (2001, "<|startoftext|>x")]
    for name, end in (("word_bpe_49k.json", 2), ("byte_bpe_50k.json", 0)):
        path = _tokenizer_assets.path(name)
        files = token_files.write(make(spark, rows), token_files.scratch_path(spark), path, end)
        got = [tuple(r) for r in token_files.digest(files).orderBy("start").collect()]
        library, at, want = Tokenizer.from_file(path), 0, []
        for d, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
            ids = [*library.encode(t or "", add_special_tokens=False).ids, end]
            want.append((d, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
            at += len(ids)
        assert got == want


@pytest.mark.parametrize("bits", [1, 3, 7, 13, 16, 17, 31])
def test_bit_packing(bits):
    ids = np.random.default_rng(bits).integers(0, 2**bits, 1003).astype(np.uint32)
    assert (token_files.unpack(token_files.pack(ids, bits), bits, 1003) == ids).all()


def test_random_access(tmp_path):
    from pyarrow import fs

    docs = [(i, np.random.default_rng(i).integers(0, 2**13, i * 700 % 9000).astype(np.uint32)) for i in range(40)]
    store = fs.LocalFileSystem()
    with store.open_output_stream(str(tmp_path / "x.tok")) as f:
        w = token_files.TokenWriter(f, 13)
        for d, ids in docs:
            w.add(d, ids)
        w.close()
    with store.open_input_file(str(tmp_path / "x.tok")) as f:
        r = token_files.TokenReader(f)
        assert all((r.document(i) == ids).all() for i, (_, ids) in reversed(list(enumerate(docs))))
        assert [d for d, _, _ in r.documents()] == [d for d, _ in docs]


def test_packing(spark):
    from dpcorpus import _tokenizer_assets

    rows = corpus(3)
    from tests.llm.test_pipeline import check_packed

    check_packed(packing.pack_documents(make(spark, rows), _tokenizer_assets.path("byte_bpe_50k.json"), 0, 2048).collect(), rows)
    out = [r.asDict() for r in packing.pack_documents(make(spark, rows), _tokenizer_assets.path("byte_bpe_50k.json"), 0, 256).collect()]
    bins = collections.defaultdict(list)
    for r in out:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 256
    sizes = np.array([r["length"] for r in out if r["length"] < 256])
    assert len(bins) <= packing.lower_bound(sizes, 256) + sum(r["length"] == 256 for r in out) + 1
    assert packing.cuts(300, 128) == [(0, 44), (44, 128), (172, 128)] and packing.cuts(256, 128) == [(0, 128), (128, 128)]


def test_crossover_keeps_every_piece_once():
    rng = random.Random(1)
    sizes = [rng.randint(1, 100) for _ in range(200)]
    a, b = (packing.Packing(sizes, 100).fit(rng.sample(range(200), 200)) for _ in range(2))
    for child in (packing.crossover(a, b, rng), packing.mutate(a, rng)):
        assert sorted(i for x in child.bins for i in x) == list(range(200))
        assert all(sum(sizes[i] for i in x) == 100 - r for x, r in zip(child.bins, child.room, strict=True))


@pytest.mark.parametrize("n", [1, 2, 3])
def test_lm_scores(spark, n, monkeypatch):
    monkeypatch.setattr(lm_scores, "CHUNK_WORDS", 500)
    rows = corpus(4)
    out = lm_scores.score(make(spark, rows), (crc_of_id(F.col("doc_id")) % 7) != 2, n).collect()
    train = [d is None or zlib.crc32(str(d).encode()) % 7 != 2 for d, _ in rows]
    counts = collections.Counter(w for (_, t), ok in zip(rows, train, strict=True) if ok for w in [*WORD.findall(low(t)), None])
    total, v = sum(counts.values()), len(counts)
    want = []
    for (d, t), ok in zip(rows, train, strict=True):
        ws = [*WORD.findall(low(t)), None]
        want.append((d, not ok, len(ws), sum(counts[w] > 0 for w in ws), total, round(sum(math.log10((counts[w] + 1) / (total + v + 1)) for w in ws), 6)))
    assert order((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in out) == order(want)
    assert all(r.score < 0 for r in out)
    again = {(r.doc_id, r.n_tokens, round(r.score, 9)): r for r in lm_scores.score(make(spark, rows), (crc_of_id(F.col("doc_id")) % 7) != 2, n, deleted=True).collect()}
    for r in out:
        x = again[r.doc_id, r.n_tokens, round(r.score, 9)]
        assert x.deleted_score == x.score or not r.held_out
    own = [r for r in again.values() if not r.held_out]
    assert sum(r.deleted_score for r in own) < sum(r.score for r in own)
    if n > 1:
        held = [r for r in out if not r.held_out]
        assert sum(r.score for r in held) > sum(r.base_score for r in held)


def mixture_by_hand(rows, train, n, weights):
    """Log10 probability of each text, and the sums of probabilities over all words, from plain counters."""
    texts = [[*WORD.findall(low(t)), "</s>"] for _, t in rows]
    grams, before = [collections.Counter() for _ in range(n + 1)], [collections.Counter() for _ in range(n + 1)]
    for ws, ok in zip(texts, train, strict=True):
        seq = ["<s>"] * (n - 1) + ws
        for i in range(n - 1, len(seq)):
            for j in range(1, n + 1):
                if ok:
                    grams[j][tuple(seq[i - j + 1 : i + 1])] += 1
                    before[j][tuple(seq[i - j + 1 : i])] += 1
    total, vocab = sum(grams[1].values()), {g[0] for g in grams[1]}

    def p(context, w):
        mix, bucket = [1 / (len(vocab) + 1), grams[1][(w,)] / total], 0
        for j in range(2, n + 1):
            c = context[len(context) - j + 1 :]
            seen = before[j][c]
            mix.append(grams[j][(*c, w)] / seen if seen else 0)
            if seen:
                bucket = 1 + (j - 2) * (lm_scores.TOP_BUCKET + 1) + min(int(math.log2(seen)), lm_scores.TOP_BUCKET)
        return float(np.dot(weights[bucket], mix))

    logs, contexts = [], set()
    for ws in texts:
        seq = ["<s>"] * (n - 1) + ws
        logs.append(sum(math.log10(p(tuple(seq[i - n + 1 : i]), seq[i])) for i in range(n - 1, len(seq))))
        contexts |= {tuple(seq[i - n + 1 : i]) for i in range(n - 1, min(len(seq), n + 10))}
    sums = [sum(p(c, w) for w in vocab) + p(c, "never seen") for c in sorted(contexts)[:40]]
    return logs, sums


@pytest.mark.parametrize("n", [2, 3])
def test_lm_mixture_by_hand_and_sums_to_one(spark, n, monkeypatch):
    held, learn = {}, lm_scores.learn_weights
    monkeypatch.setattr(lm_scores, "learn_weights", lambda *a: held.setdefault("w", learn(*a)))
    rows = [r for r in corpus(9, 40) if r[0] is not None and r[0] != 11]
    train = [zlib.crc32(str(d).encode()) % 7 != 2 for d, _ in rows]
    got = {r.doc_id: r.score for r in lm_scores.score(make(spark, rows), (crc_of_id(F.col("doc_id")) % 7) != 2, n).collect()}
    logs, sums = mixture_by_hand(rows, train, n, held["w"])
    assert all(abs(got[d] - x) < 1e-6 * max(1, abs(x)) for (d, _), x in zip(rows, logs, strict=True))
    assert np.allclose(sums, 1) and np.allclose(held["w"].sum(1), 1)


def test_lm_weights_lose_little_to_rounding():
    """Weights from the rounded histogram against exact EM: mean log10 probability of the events within 0.002."""
    rng = np.random.default_rng(2)
    n, order = 20_000, 3
    k = order + 1
    bucket = 1 + (lm_scores.TOP_BUCKET + 1) + rng.integers(0, 4, n)  # contexts of two words
    p = 10 ** rng.uniform(-5, 0, (n, k)) * (rng.random((n, k)) < [1, 0.9, 0.7, 0.4])
    weights = np.full((lm_scores.buckets(order), k), 1 / k)
    for _ in range(60):
        share = weights[bucket] * p
        share /= share.sum(1, keepdims=True)
        total = np.stack([np.bincount(bucket, share[:, i], len(weights)) for i in range(k)], 1) + 0.5
        weights = total / total.sum(1, keepdims=True)
    level = np.where(p > 0, np.minimum(np.rint(-np.log2(np.maximum(p, 1e-300) / p.max(1, keepdims=True)) * lm_scores.STEPS), lm_scores.FLOOR), lm_scores.FLOOR).astype(np.int64)
    code = bucket
    for x in level.T:
        code = code * (lm_scores.FLOOR + 1) + x
    codes, counts = np.unique(code, return_counts=True)
    rounded = lm_scores.learn_weights(codes, counts.astype(float), order)
    mean = lambda w: np.log10((w[bucket] * p).sum(1)).mean()
    assert mean(weights) - 0.002 < mean(rounded) <= mean(weights) + 1e-6


def test_pu_risk_and_prior_against_numpy(spark):
    """The fitted weights are a stationary point of the unbiased risk, whose negative part stays over 0, and the prior is the least ratio."""
    rng = random.Random(11)
    kinds = ["the", "of", "stone", "Light", "over!", "x#", "4th", "a.b"]
    texts = [(i, " ".join(rng.choices(kinds, [rng.random() + (0.3 if i % 3 else 0) * (k < 4) for k in range(8)], k=rng.randint(20, 60)))) for i in range(600)]
    labels = spark.createDataFrame([(i, int(i % 3 != 0)) for i in range(0, 600, 2)], "doc_id bigint, quality int")
    model = quality_pu.fit(make(spark, texts), labels, ridge=1e-4, max_steps=40)
    import pyarrow as pa

    x = quality_pu.features(pa.array([t for _, t in texts]))
    positive = np.array([i % 2 == 0 and i % 3 != 0 and zlib.crc32(str(i).encode()) % 5 != 0 for i, _ in texts])
    scale = x.std(0)
    z = np.column_stack([np.ones(len(x)), np.clip((x - x.mean(0)) / np.where(scale < 1e-5, 1, scale), -8, 8)])
    assert np.allclose(model.mean, x.mean(0))
    f = z @ model.weights
    slope = (1 / (1 + np.exp(-f))) @ z / len(x) - model.prior * z[positive].mean(0) + 1e-4 * model.weights
    assert np.abs(slope).max() < 2e-3
    assert np.logaddexp(0, f).mean() - model.prior * np.logaddexp(0, f[positive]).mean() >= 0
    frame = spark.createDataFrame([(row.tolist(), float(p)) for row, p in zip(x, positive, strict=True)], "x array<double>, positive double")
    got = quality_pu.estimate_prior(frame, model, len(x), positive.sum(), bins=400)
    ratios, n_pos = [], positive.sum()
    for cut in np.arange(400) * 0.1 - 20:
        u, p = (f >= cut).mean(), (f[positive] >= cut).mean()
        if p >= 0.2:
            ratios.append(u / p + math.sqrt(p / n_pos + u / len(x)) / p)
    assert abs(got - min(max(min(ratios), 0.05), 0.98)) < 1e-6


def test_quality_scores_repeated_rows_alike(spark):
    rows = [(i, "the stone of light over it " * (3 + i % 5)) for i in range(40)]
    rows += [rows[0], rows[0], (50, "$$ !! ##"), (50, "$$ !! ##")]
    labels = spark.createDataFrame([(i, 1) for i in range(30)] + [(0, 1), (50, 0)], "doc_id bigint, quality int")
    got = [(r["doc_id"], r["score"]) for r in quality_pu.score(make(spark, rows), quality_pu.fit(make(spark, rows), labels)).collect()]
    assert len(got) == len(rows) and len({s for d, s in got if d == 0}) == len({s for d, s in got if d == 50}) == 1


def test_lm_counts_are_exact():
    """Counts that a chunk gets back equal counts by hand, deleted ones too."""
    import pyarrow as pa

    ws = [["a", "b", "a"], ["a", "b"], []]
    batch = pa.RecordBatch.from_pydict({"doc_id": [1, 2, 3], "text": [" ".join(x) for x in ws], "train": [True, True, True]})

    class Context:
        def partitionId(self):  # noqa: N802
            return 0

    import pyspark

    old = pyspark.TaskContext.get
    pyspark.TaskContext.get = staticmethod(Context)
    try:
        store = list(lm_scores._store(iter([batch]), (1, 2)))[0]
    finally:
        pyspark.TaskContext.get = old
    asked = list(lm_scores._ask(2, 3)(iter([store])))
    table = pa.Table.from_batches(asked).to_pandas()
    answers = pa.concat_tables([lm_scores._answer(pa.Table.from_pandas(g, schema=asked[0].schema, preserve_index=False)) for _, g in table.groupby(["order_no", "part"])])
    row, chunk = next(lm_scores._chunks(store, 2))
    row["answers"] = [a for a in answers.to_pylist() if a["chunk"] >= 0]
    uni, bi = lm_scores._counts(row, chunk, False)
    assert uni.tolist() == [3, 3, 2, 3, 3, 3, 3, 2, 3, 3, 3]  # pad a b a end, pad a b end, pad end
    assert bi.tolist() == [2, 2, 1, 1, 2, 2, 1, 1]
    assert lm_scores._counts(row, chunk, True)[1].tolist() == [1, 1, 0, 0, 1, 1, 0, 0]


def test_quality_classifier_holds_out_and_separates(spark):
    rng = random.Random(5)
    good = [(i, " ".join(rng.choice(["the", "of", "word", "river", "stone", "light", "over"]) + rng.choice(["", "s", "ing", "."]) for _ in range(rng.randint(40, 120)))) for i in range(0, 900)]
    bad = [(i, ("SPAM$$$ !!! " * rng.randint(10, 50))) for i in range(900, 1100)]
    docs = make(spark, good + bad + [(5000, None), (5001, "")])
    labels = spark.createDataFrame([(i, 1) for i, _ in good[:400]] + [(i, 0) for i, _ in bad[:100]] + [(99999, 1), (None, 1), (3, None)], "doc_id bigint, quality int")
    model = quality_pu.fit(docs, labels)
    assert 0.7 < model.prior < 0.95
    out = quality_pu.score(docs, model)
    assert out.columns == [*docs.columns, "score", "predicted"]
    got = {r["doc_id"]: r["score"] for r in out.collect()}
    assert np.mean([got[i] >= 0.3 for i, _ in good]) > 0.98 and np.mean([got[i] < 0.3 for i, _ in bad]) > 0.95
    assert all(0 <= s <= 1 for s in got.values())
    flipped = labels.withColumn("quality", F.when(crc_of_id(F.col("doc_id")) % 5 == 0, 1 - F.col("quality")).otherwise(F.col("quality")))
    again = quality_pu.fit(docs, flipped)
    assert np.allclose(again.weights, model.weights, atol=1e-6)


@pytest.mark.parametrize("keep_first", [False, True])
@pytest.mark.parametrize("chunk", [2048, 2])
def test_suffix_dedup(spark, keep_first, chunk, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "CHUNK_CONTEXTS", chunk)
    rng = random.Random(6)
    passage = "".join(rng.choice("abcdefghij ") for _ in range(900))
    rows = [(i, "".join(rng.choice("klmnop ") for _ in range(rng.randint(0, 300))) + passage[rng.randint(0, 100) : rng.randint(600, 900)] + "é" * i) for i in range(14)]
    rows += [(50, "ab" * 600), (51, None), (52, ""), (53, "x" * 399), (54, "x" * 401), (55, rows[3][1])]
    length, marks, seen = 400, [], collections.defaultdict(list)
    for k, (_, t) in enumerate(rows):
        raw = (t or "").encode()
        marks.append(np.zeros(len(raw), bool))
        for s in range(len(raw) - length + 1):
            seen[raw[s : s + length]].append((k, s))
    for places in seen.values():
        if len(places) > 1:
            for k, s in places[1:] if keep_first else places:
                marks[k][s : s + length] = True
    want = []
    for (d, t), m in zip(rows, marks, strict=True):
        rest = np.frombuffer((t or "").encode(), np.uint8)[~m].tobytes()
        spans = int((np.diff(np.concatenate(([0], m.astype(int)))) == 1).sum())
        want.append((d, len(m), int(m.sum()), spans, hashlib.sha256(rest).hexdigest()))
    out = suffix_dedup.remove_repeats(make(spark, rows), length, keep_first).drop("kept_text")
    assert order(map(tuple, out.collect())) == order(want)


def test_longest_factors_against_brute_force():
    rng = np.random.default_rng(7)
    for _ in range(20):
        text = rng.integers(97, 99, 60).astype(np.uint8)
        depth, n = 16, 44
        starts = np.arange(n)
        levels = suffix_dedup.suffix_ranks(text, depth)
        sa = suffix_dedup.suffix_order(levels, starts, depth)
        strings = [text[i : i + depth].tobytes() for i in starts]
        assert [strings[i] for i in sa] == sorted(strings)
        shared = np.concatenate(([0], suffix_dedup.common_prefix(levels, text, sa[:-1], sa[1:], depth)))
        lpf = np.zeros(n, int)
        lpf[sa] = suffix_dedup.longest_factors(shared, sa, 1)
        for i in range(n):
            best = 0
            for j in range(i):
                k = 0
                while k < depth and text[i + k] == text[j + k]:
                    k += 1
                best = max(best, k)
            assert lpf[i] == best


def test_decontamination(spark):
    rng = random.Random(8)
    vocab = [f"w{i}" for i in range(40)]
    items = [(i, " ".join(rng.choice(vocab) for _ in range(n))) for i, n in enumerate((12, 30, 10, 9, 2, 1, 15))] + [(90, None), (91, "..."), (92, "solo"), (None, "p q r s t u v x y z"), (1, "dup item words")]
    rows = [(i, " ".join(rng.choice(vocab) for _ in range(rng.randint(0, 60)))) for i in range(30)]
    rows += [(100 + i, f"head {t} TAIL" if t else t) for i, (_, t) in enumerate(items)] + [(200, ("W1, " + items[1][1].upper()).replace(" ", "; ")), (201, "a solo b"), (201, "a solo b")]
    cut = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
    wins = [(str(d) if d is not None else "", tuple(w[s : s + 10])) for d, t in items for w in [cut(t)] if w for s in range(max(1, len(w) - 9))]
    want = []
    for d, t in rows:
        w, hit, found = cut(t), set(), set()
        for item, x in wins:
            for s in range(len(w) - len(x) + 1):
                if tuple(w[s : s + len(x)]) == x:
                    hit |= set(range(s, s + len(x)))
                    found.add(item)
        want.append((d, len(w), len(hit), tuple(sorted(found)), bool(hit)))
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    out = decontaminate.contamination(make(spark, rows), bench)
    assert order((r["doc_id"], r["n_words"], r["n_hit"], tuple(r["items"]), r["contaminated"]) for r in out.collect()) == order(want)
    kept = decontaminate.drop_contaminated(make(spark, rows), bench)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(d for d, _, _, _, bad in want if not bad)


def test_host_rules_verdict_joins_back(spark):
    fine = " ".join(f"word{i}" for i in range(60))
    rows = [(i, fine, "good") for i in range(200)] + [(1000 + i, "bad" if i % 10 else fine, "spam") for i in range(200)] + [(2000 + i, fine, f"h{i}") for i in range(30)] + [(3000, None, None), (3001, "a b a b a b a b " * 20, "good")]
    got = {r["doc_id"]: r for r in host_rules.apply_rules(make(spark, rows)).collect()}
    assert got[0]["kept"] and got[2000]["kept"] and not got[3000]["kept"] and not got[3001]["kept"]
    assert not got[1000]["kept"] and not got[1000]["base_failed"]  # a fine text of a rejected host
    assert got[3001]["n_repeat_words"] == 160


def test_host_rules_judge_hosts_by_the_others(spark):
    """The same rate is rejected beside good hosts and kept among its like; few rows do not reject a host."""
    fine, poor = " ".join(f"word{i}" for i in range(60)), "too short"
    host = lambda name, base, n, bad: [(base + i, poor if i < bad else fine, name) for i in range(n)]
    ordinary = [x for k in range(20) for x in host(f"h{k}", 1000 * k, 100, 10 + k % 5)]
    kept = lambda rows: {r["doc_id"] for r in host_rules.apply_rules(make(spark, rows)).where("kept").collect()}
    got = kept(ordinary + host("bad", 50_000, 100, 70) + host("tiny", 60_000, 2, 1))
    assert {50_099, 50_070}.isdisjoint(got) and 60_001 in got and all(1000 * k + 99 in got for k in range(20))
    alike = [x for k in range(20) for x in host(f"h{k}", 1000 * k, 100, 70)]
    assert kept(alike) == {1000 * k + i for k in range(20) for i in range(70, 100)}


def test_host_rules_sql_rejects_the_same_hosts(spark, tmp_path):
    import duckdb

    fine = " ".join(f"word{i}" for i in range(60))
    rows = [(100 * k + i, "poor" if i < (70 if k == 3 else 8 + k) else fine, None if k == 5 else f"h{k}") for k in range(12) for i in range(100)]
    make(spark, rows).write.parquet(f"{tmp_path}/documents.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    want = dict(con.sql(f"SELECT doc_id, kept FROM ({sql.host_rules()})").fetchall())
    got = {r["doc_id"]: r["kept"] for r in registry.queries()["op10_quality_rules"](spark, str(tmp_path)).collect()}
    assert got == want and not got[399] and got[299] and got[599]


def test_components_settle_or_raise(spark):
    from dpcorpus.llm import graph

    chain = spark.createDataFrame([(i, i + 1) for i in range(40)], "a bigint, b bigint")
    got = sorted(map(tuple, graph.components(chain, Scratch(spark, "chain")).collect()))
    assert got == [(i, 0) for i in range(41)]
    with pytest.raises(RuntimeError, match="have not settled after 2 rounds"):
        graph.components(chain, Scratch(spark, "chain"), max_rounds=2)


def test_licenses_of_repeated_rows_count_once(spark):
    rows = [(1, "one two three four\nReleased under the MIT License."), (1, "one two three four\nReleased under the MIT License."), (2, "one two three four\nReleased under the MIT License.")]
    got = sorted((r["doc_id"], r["license_id"], r["n_units"]) for r in licenses.scan(make(spark, rows)).collect())
    assert got == [(1, "MIT", 1), (2, "MIT", 1)]


def test_licenses_size_bounds(spark):
    rows = [(1, "some intro line of words\nReleased under the MIT license\nand the end of it"), (2, "Released under the MIT License."), (3, None), (4, "released"), (5, "a b c d e f g Released under the MIT License.")]
    got = {(r["doc_id"], r["license_id"]): r for r in licenses.scan(make(spark, rows)).collect()}
    assert got[1, "MIT"]["dice"] == 1.0 and not got[1, "MIT"]["whole_text"] and (2, "MIT") in got and not any(d in (3, 4, 5) for d, _ in got)


def test_licenses_find_wrapped_notices(spark):
    rng = random.Random(6)
    story = lambda n: [" ".join(rng.choice("alpha beta gamma delta of the and to".split()) for _ in range(9)) for _ in range(n)]
    wrapped = {k: re.findall(r"\S.{0,60}(?:\s|$)", licenses.TEMPLATES[k]) for k in ("MIT-text", "Apache-2.0-header", "BSD-2-Clause-text", "ISC-text", "GPL-header", "CC0-1.0")}
    rows = [(i, "\n".join([*story(60), "", *[f" * {x}" for x in part[:2]], "", *part[2:], *story(60)])) for i, part in enumerate(wrapped.values())]
    rows += [(10, rows[0][1]), (10, rows[0][1]), (11, "\n".join(story(80))), (12, "\n".join([*story(9), *wrapped["MIT-text"][:3], *story(9)]))]
    got = {(r["doc_id"], r["license_id"]): r for r in licenses.scan(make(spark, rows)).collect()}
    # the first line of the long Apache notice is the short one
    by_line = {(r["doc_id"], r["license_id"]): r for r in licenses.scan(make(spark, rows), windows=False).collect()}
    assert set(by_line) == {(1, "Apache-2.0")} and got.pop((1, "Apache-2.0")) == by_line[1, "Apache-2.0"]
    assert set(got) == {*enumerate(wrapped), (10, "MIT-text")}
    assert all(r["dice"] == 1.0 and r["n_units"] == 1 and not r["whole_text"] for r in got.values())
    # where a line matches, windows change nothing
    line = [(1, "one two\nReleased under the MIT License.\nthree\nReleased under the MIT License."), (2, "Released under the\nMIT License.")]
    assert order(licenses.scan(make(spark, line)).collect()) == order(licenses.scan(make(spark, line), windows=False).collect())


@pytest.mark.parametrize("name", ["op2", "op3", "op4", "op5", "op6", "op7", "op8", "op9", "op10", "op1"])
def test_empty_tables(spark, tmp_path, name):
    d = str(tmp_path)
    make(spark, [(1, "a")]).limit(0).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([], "item_id bigint, text string").write.parquet(f"{d}/benchmark.parquet")
    query = next(f for k, f in registry.queries().items() if k.startswith(f"{name}_"))
    assert query(spark, d).collect() == []


@pytest.mark.parametrize("name", list(registry.oracle_sql()))
def test_sql_twins(same_rows, name):
    same_rows(registry.queries()[name], registry.oracle_sql()[name])


def test_sql_holds_templates():
    assert "MIT License" in sql.licenses()


def test_scratch_is_in_the_shared_folder(spark):
    assert Scratch(spark, "x").root.startswith(spark.conf.get("spark.checkpoint.dir"))


def twins():
    """Two words of 1,024 letters that polynomial hashes modulo 2**64 cannot tell apart."""
    a = "a"
    for _ in range(10):
        a += a.translate(str.maketrans("ab", "ba"))
    return a, a.translate(str.maketrans("ab", "ba"))


def long_text(seed, n=2_500_000):
    rng = random.Random(seed)
    vocab = ["".join(rng.choice("abcdefghijklm") for _ in range(rng.randint(1, 9))) for _ in range(5000)]
    words, size = [], 0
    while size < n:
        words.append(rng.choice(vocab))
        size += len(words[-1]) + 1
    return " ".join(words)


def test_word_hashes_tell_twins_apart_and_ignore_strides():
    from dpcorpus.llm import textkernels as tk

    a, b = twins()
    text = long_text(1, 300_000) + "\n" + a + " " + b + " " + "y" * 70_000 + " end"
    data = np.frombuffer(text.encode(), np.uint8)
    whole, first = tk.word_hashes(data, np.array([0, len(data)]))
    assert len(set(whole[-4:].tolist())) == 4 and first.tolist() == [0, len(text.split())]
    parts = list(tk.word_strides(data, 5000))
    assert len(parts) > 40 and [x for x, _ in parts[1:]] == [y for _, y in parts[:-1]]
    cut = [tk.word_hashes(data[x:y], np.array([0, y - x]))[0] for x, y in parts]
    assert np.array_equal(np.concatenate(cut), whole)
    groups = collections.defaultdict(set)
    for w, h in zip(text.split(), whole.tolist(), strict=True):
        groups[w].add(h)
    assert all(len(x) == 1 for x in groups.values()) and len({min(x) for x in groups.values()}) == len(groups)


def test_twins_and_long_texts(spark):
    """Words that collide under weak hashes, and texts longer than any block or stride, through op2, op4, op5, op6 and op8."""
    from dpcorpus import _tokenizer_assets
    from tokenizers import Tokenizer

    a, b = twins()
    big, passage = long_text(2), long_text(3, 3000)
    rows = [(1, a), (2, b), (3, f"{a} {b}"), (4, big), (5, "x " + big), (6, passage), (7, big[:2_097_000] + " " + passage + " " + big[2_097_000:2_200_000])]
    df = make(spark, rows)
    out = ngram_join.near_duplicates(df).select("doc_id", "n_shingles", "component_id")
    assert order(map(tuple, out.collect())) == order(components(rows))

    for name, end in (("word_bpe_49k.json", 2), ("byte_bpe_50k.json", 0)):
        path = _tokenizer_assets.path(name)
        library = Tokenizer.from_file(path)
        ids = {d: [*library.encode(t, add_special_tokens=False).ids, end] for d, t in rows}
        crc = lambda x: zlib.crc32(np.array(x, "<u4").tobytes())
        if end == 2:
            files = token_files.write(df, token_files.scratch_path(spark), path, end)
            got = {r["doc_id"]: (r["n_tokens"], r["ids_crc32"]) for r in token_files.digest(files).collect()}
            assert got == {d: (len(x), crc(x)) for d, x in ids.items()}
        else:
            got = collections.defaultdict(dict)
            for r in packing.pack_documents(df, path, end, 2048).collect():
                got[r["doc_id"]][r["piece"]] = (r["start"], r["length"], r["ids_crc32"])
            assert got == {d: {k: (s, n, crc(x[s : s + n])) for k, (s, n) in enumerate(packing.cuts(len(x), 2048))} for d, x in ids.items()}

    counts = collections.Counter(w for _, t in rows for w in [*t.split(), None])
    total, v = sum(counts.values()), len(counts)
    for r in lm_scores.score(df, F.lit(True), 2).collect():
        ws = [*dict(rows)[r["doc_id"]].split(), None]
        assert r["n_tokens"] == len(ws) and abs(r["base_score"] / sum(math.log10((counts[w] + 1) / (total + v + 1)) for w in ws) - 1) < 1e-9

    length, marks, seen = 400, {d: np.zeros(len(t), bool) for d, t in rows}, collections.defaultdict(list)
    for d, t in rows:
        raw = t.encode()
        for s in range(len(raw) - length + 1):
            seen[hash(raw[s : s + length])].append((d, s))
    for places in seen.values():
        if len(places) > 1:
            for d, s in places:
                marks[d][s : s + length] = True
    got = {r["doc_id"]: (r["n_removed"], r["kept_sha256"]) for r in suffix_dedup.remove_repeats(df, length, False).collect()}
    assert got == {d: (int(marks[d].sum()), hashlib.sha256(np.frombuffer(t.encode(), np.uint8)[~marks[d]].tobytes()).hexdigest()) for d, t in rows}
    assert got[1][0] == 0 or marks[1].any()


@pytest.mark.parametrize("block", [2, 7])
def test_ngram_join_large_groups_meet_in_blocks(spark, block, monkeypatch):
    """Texts that share frequent shingles but mostly don't link, with pairing by rows shut off."""
    monkeypatch.setattr(ngram_join, "PAIRED", 1)
    monkeypatch.setattr(ngram_join, "BLOCK", block)
    rng = random.Random(block)
    common, rows = [f"c{i}" for i in range(40)], []
    for i in range(40):
        own = [f"o{rng.randint(0, 3)}x{j}" for j in range(rng.randint(4, 14))]
        at = rng.randint(0, 3)
        rows.append((i, " ".join(common[at:] + own)))
    rows += [(100 + i, " ".join([f"w{j}" for j in range(i * 12, i * 12 + 120)])) for i in range(6)]
    out = ngram_join.near_duplicates(make(spark, rows)).select("doc_id", "n_shingles", "component_id")
    assert order(map(tuple, out.collect())) == order(components(rows))


def test_ngram_join_a_block_with_itself_is_sent_once(spark):
    """A text of a group that fits one block is one row, and that block's sets still meet each other."""
    rows = [(7, sig, sig, 50, 0, 5, 1) for sig in range(1, 6)]
    groups = spark.createDataFrame(rows, "g bigint, sig bigint, root bigint, n bigint, pos bigint, k bigint, blocks bigint")
    assert sorted((r["sig"], r["kind"]) for r in ngram_join._of_blocks(groups).collect()) == [(sig, 2) for sig in range(1, 6)]
    base = np.arange(100, dtype=np.uint64)
    sets = [base, base[:90], base[50:], base[:60], base + np.uint64(1000)]
    block = ngram_join.Block(80)
    for i, x in enumerate(sets):
        block.hold(i, i, len(x), x)
    assert list(block.among()) == [(0, 1)]


def test_ngram_join_sifts_sets_before_the_shuffle(spark):
    rng = np.random.default_rng(5)
    sigs = rng.integers(-(2**63), 2**63 - 1, 3000)
    sets = spark.createDataFrame([(int(s), b"x") for s in sigs], "sig bigint, grams binary")
    wanted = {int(s) for s in sigs[::10]}
    out, shared = ngram_join.sifted(sets, spark.createDataFrame([(s,) for s in wanted], "sig bigint"))
    got = {r["sig"] for r in out.collect()}
    shared.destroy()
    assert wanted <= got and len(got - wanted) < 600
    none, shared = ngram_join.sifted(sets, spark.createDataFrame([], "sig bigint"))
    assert none.count() == 0
    shared.destroy()
