"""The experiments: private vocabularies, three-stage training, model grids, sweeps, exposure.

Model sizes and numbers of updates are parameters; the registered queries use small models, so
they show plans and directions of effects rather than scores of large encoders.
"""

from __future__ import annotations

import math
import re
import threading
import uuid
from collections.abc import Callable, Iterator, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.util import inheritable_thread_target

from dpcorpus.functions.text import build_examples, split_words, strip_html
from dpcorpus.lm import tagger as tg
from dpcorpus.lm import trainer as tr
from dpcorpus.lm.count_lm import CountMaskedLM, contexts_of, hint_items
from dpcorpus.lm.models import LogLinearMaskedLM, SoftmaxClassifier
from dpcorpus.lm.optim import AdamW, Privacy, ShardPlan
from dpcorpus.operators import canaries as cn
from dpcorpus.operators import entities as en
from dpcorpus.operators import histogram as hi
from dpcorpus.operators import masking as mk
from dpcorpus.operators import vocab as vo
from dpcorpus.plans.base import query
from dpcorpus.plans.methods import WORDS, renyi_sql, tuple_counts, tuples_sql
from dpcorpus.privacy import accountant as ac
from dpcorpus.privacy import calibration as ca
from dpcorpus.privacy import ledger as le
from dpcorpus.sources.scratch import Written, shared_root, written
from dpcorpus.sources.tables import table

PUBLIC_SOURCES = ["src0", "src1", "src2", "src3", "src4"]
#: Taggers that are fitted at one time: each holds its words on the executors, and one's sums meet on the driver while the other's are made.
FITTING = threading.BoundedSemaphore(2)


def together(spark: SparkSession, jobs: Sequence[Callable]) -> list:
    """What the calls return, in their order. They run at one time, so the executors work for some while the driver or a job's start holds others."""
    pool = ThreadPoolExecutor(max(1, len(jobs)))
    try:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(job)) for job in jobs]]
    finally:
        pool.shutdown(cancel_futures=True)


@dataclass(frozen=True)
class Config:
    """One model: its corpora, privacy and sizes. ``key`` is fixed so that results repeat; a real release takes ``noise.new_key()``."""

    name: str = "strong"
    tuple_words: int = 64
    count_sigma: float = 10.0
    count_delta: float = 1e-6
    piece_votes: float = 60.0
    private_vocabulary: bool = True
    noise_multiplier: float | None = 2.72
    clip_norm: float = 0.5
    delta: float = 1e-5
    plan: ShardPlan = ShardPlan(4, 64, 2)
    #: Epochs of each stage; a stage has as many updates as cover its examples that often (in expectation, where private).
    epochs: float = 1.0
    width: int = 16
    lr: float = 0.1
    key: str = "experiment"
    domain: str = "documents"
    use_domain: bool = True
    third_corpus: bool = False


#: The five models that are compared.
MODELS = (
    Config("public", use_domain=False, private_vocabulary=False, noise_multiplier=None),
    Config("domain", private_vocabulary=False, noise_multiplier=None),
    Config("third", use_domain=False, third_corpus=True, private_vocabulary=False, noise_multiplier=None),
    Config("weak", noise_multiplier=0.957),
    Config("strong", noise_multiplier=2.72),
)


def corpora(spark: SparkSession, d: str, domain: str = "documents") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(public, domain, third): the public part is the benchmark and a few sources."""
    docs = table(spark, d, "documents").select("doc_id", "text", "source")
    pages = table(spark, d, "pages").select(F.col("page_id").alias("doc_id"), strip_html(F.col("html")).alias("text"))
    public = docs.where(F.col("source").isin(PUBLIC_SOURCES)).select("doc_id", "text")
    public = public.unionByName(table(spark, d, "benchmark").select((-F.col("item_id") - 1).alias("doc_id"), "text"))
    turns = table(spark, d, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "text"))).alias("t"))
    own = {
        "documents": docs.where(~F.col("source").isin(PUBLIC_SOURCES)).select("doc_id", "text"),
        "conversations": turns.select(F.col("conv_id").alias("doc_id"), F.array_join(F.col("t.text"), "\n").alias("text")),
        "pages": pages,
    }[domain]
    return public, own, pages


def vocabulary(examples: DataFrame, cfg: Config, work: Written) -> tuple[vo.Vocabulary, float]:
    """Vocabulary from the private or the plain histogram of the examples, and its epsilon."""
    if cfg.private_vocabulary:
        out = hi.release_histogram(examples, sigma=cfg.count_sigma, delta=cfg.count_delta, release_id=f"vocabulary-{cfg.domain}", key=cfg.key, path=f"{work.root}/release-{cfg.name}", tuple_words=cfg.tuple_words, allow_large_epsilon=True)
        hist, eps = out.df, out.epsilon
    else:
        hist, eps = hi.plain_histogram(examples, "presence").select("word", F.col("votes").cast("double").alias("noisy")).where("noisy >= 10"), math.inf
    return vo.threshold_trainer(hist, threshold=cfg.piece_votes, rounds=2), eps


def masked(examples: DataFrame, vocab: vo.Vocabulary, cfg: Config) -> DataFrame:
    return mk.make_masked(vo.tokenize(examples, vocab), 0.15, cfg.key, vocab.index["[MASK]"], len(vocab)).where(F.size("positions") > 0)


@dataclass
class Prepared:
    """What models with one vocabulary share: the model after its public stage, and masked rows of the later stages."""

    vocab: vo.Vocabulary
    epsilon: float
    model: LogLinearMaskedLM
    weights: np.ndarray
    public: DataFrame
    later: dict[str, DataFrame]
    sizes: dict[str, int]
    updates: dict[str, int]


@dataclass
class Trained:
    model: LogLinearMaskedLM
    vocab: vo.Vocabulary
    weights: np.ndarray
    epsilon_vocabulary: float
    epsilon_training: float
    #: Mean over all masked places of the last stage.
    loss: float
    #: (stage, examples, updates), and what each stage cost.
    stages: tuple[tuple[str, int, int], ...] = ()
    costs: dict = field(default_factory=dict)
    ledger: DataFrame | None = None


def _updates(n: int, cfg: Config) -> int:
    return max(1, math.ceil(cfg.epochs * n / cfg.plan.batch_size))


def prepare(spark: SparkSession, d: str, cfg: Config, work: Written, share: float = 1.0) -> Prepared:
    """Steps one and two: the vocabulary from the domain (or the public text), and training on public text."""
    texts = dict(zip(("public", "domain", "third"), corpora(spark, d, cfg.domain), strict=True))
    examples = {k: build_examples(x, tuple_words=cfg.tuple_words) for k, x in texts.items()}
    vocab, eps = vocabulary(examples["domain" if cfg.use_domain else "public"], cfg, work)
    model = LogLinearMaskedLM(len(vocab), cfg.width, mask_id=vocab.index["[MASK]"], single=True)
    stages = ["public", *(["third"] if cfg.third_corpus else []), *(["domain"] if cfg.use_domain else [])]
    rows = {"public": work.save(masked(examples["public"], vocab, cfg), f"public-{cfg.name}")}
    sizes = {"public": rows["public"].count()}
    updates = {"public": _updates(sizes["public"], cfg)}

    def train() -> tr.Run:
        return tr.fit(rows["public"], model, tr.masked_examples, plan=cfg.plan, updates=updates["public"], optimizer=AdamW(cfg.lr, 0.0), privacy=None, n_examples=max(1, sizes["public"]), sampler="bins", key=f"{cfg.key}0", share=share)

    def later() -> dict[str, DataFrame]:
        return {k: work.save(masked(examples[k], vocab, cfg), f"{k}-{cfg.name}") for k in stages[1:]}

    run, more = together(spark, [train, later])
    sizes |= {k: x.count() for k, x in more.items()}
    return Prepared(vocab, eps, model, run.weights, rows["public"], more, sizes, updates)


def finish(p: Prepared, cfg: Config, path: str | None = None, spark: SparkSession | None = None, share: float = 1.0) -> Trained:
    """Step three: further training, private if asked. With ``path``, snapshots and a ledger of both charges are written there."""
    return finish_at(p, cfg, (cfg.epochs,), path, spark, share)[0]


def finish_at(p: Prepared, cfg: Config, epochs: Sequence[float], path: str | None = None, spark: SparkSession | None = None, share: float = 1.0) -> list[Trained]:
    """Step three for several lengths of its last stage. Draws, noise and rate of an update do not depend on how many follow,
    so the longest run passes through the weights of all shorter ones."""
    w, eps_t, stages, costs = p.weights, math.inf, [("public", p.sizes["public"], p.updates["public"])], {}
    last, ends = p.public, [[w, eps_t, stages, costs]] * len(epochs)
    names = [k for k in p.later if k != "third" or cfg.third_corpus]
    if path:
        tr.save(tr.Run(w), spark, f"{path}/public")
        if cfg.private_vocabulary:
            le.charge(spark, f"{path}/ledger", f"vocabulary-{cfg.name}", "vocabulary", p.epsilon, cfg.count_delta)
    for name in names:
        rows, n = p.later[name], p.sizes[name]
        lengths, held = [_updates(n, replace(cfg, epochs=e)) for e in (epochs if name == names[-1] else (cfg.epochs,))], {}
        keep = lambda step, at, held=held, lengths=lengths: held.update({step + 1: at}) if step + 1 in lengths else None
        noise = Privacy(cfg.clip_norm, cfg.noise_multiplier, cfg.key) if name == "domain" and cfg.noise_multiplier else None
        # bins deal out every row once an epoch; the accountant of private stages assumes Poisson draws
        run = tr.fit(rows, p.model, tr.masked_examples, plan=cfg.plan, updates=max(lengths), optimizer=AdamW(cfg.lr, 0.0), privacy=noise, n_examples=max(1, n), sampler="poisson" if noise else "bins", key=f"{cfg.key}-{name}", start=w, delta=cfg.delta, share=share, at_step=keep)
        last, ends = rows, []
        for updates in lengths:
            part = tr.Run(held[updates], run.history[:updates], run.history[updates - 1]["epsilon"], updates)
            ends.append([part.weights, part.epsilon if noise else eps_t, [*stages, (name, n, updates)], costs | {name: part.cost()}])
        w, eps_t, stages, costs = ends[-1]
        if path:
            tr.save(run, spark, f"{path}/{name}")
            if noise:
                le.charge(spark, f"{path}/ledger", f"training-{cfg.name}", "training", eps_t, cfg.delta)
    ledger = spark.read.schema(le.SCHEMA).parquet(f"{path}/ledger") if path and (cfg.private_vocabulary or cfg.noise_multiplier) else None

    def trained(w: np.ndarray, eps_t: float, stages: list, costs: dict) -> Trained:
        loss = tr.masked_loss(last, p.model, w).first()["mean_loss"] if stages[-1][1] else math.nan
        return Trained(p.model, p.vocab, w, p.epsilon, eps_t, loss, tuple(stages), costs, ledger)

    return together(last.sparkSession, [lambda e=e: trained(*e) for e in ends])


def three_stage(spark: SparkSession, d: str, cfg: Config, path: str | None = None, share: float = 1.0) -> Trained:
    """Vocabulary from the domain, training on public text, then on domain text (private if asked)."""
    work = Written(spark, "three-stage")
    try:
        return finish(prepare(spark, d, cfg, work, share), cfg, path, spark, share)
    finally:
        work.close()


def word_blocks(trained: Trained, labels: list[str], words: DataFrame) -> Callable[[Iterator[pa.RecordBatch]], Iterator[tg.Block]]:
    """What makes a task's texts to blocks: a distinct word's features are the model's embeddings of its pieces and four numbers of its shape."""
    shared = words.sparkSession.sparkContext.broadcast((trained.model.parts(trained.weights)[0], trained.vocab))
    classes = {t: i for i, t in enumerate(labels)}

    def features(words: list[str]) -> np.ndarray:
        e, vocab = shared.value
        unknown, out = vocab.index[vocab.specials[1]], np.zeros((len(words), e.shape[1] + tg.SHAPE))
        for i, w in enumerate(words):
            runs = re.findall(r"[^\W_]+", w.lower())
            cut = [p for r in runs for p in vocab.segment(r)] or [unknown]
            out[i, : e.shape[1]] = e[cut].mean(0)
            out[i, e.shape[1] :] = min(len(w), 40) / 40, sum(c.isdigit() for c in w) / max(1, len(w)), len(cut) / 10, min(len(runs), 5) / 5
        return out

    return lambda batches: tg.blocks(batches, classes, features)


def tagger(train: DataFrame, trained: Trained, labels: list[str], steps: int = 300, plain_share: float = 0.25) -> tuple[SoftmaxClassifier, np.ndarray]:
    """A linear tagger on frozen representations, its own and its neighbours', fitted on all words.

    A word that is no entity counts ``plain_share``, else the rare classes drown.
    """
    model = SoftmaxClassifier(3 * trained.model.k + tg.SHAPE, len(labels))
    with FITTING:
        return model, tg.fit(train, word_blocks(trained, labels, train), model, AdamW(0.1, 0.0), steps, plain_share)


def tagged_words(test: DataFrame, trained: Trained, model: SoftmaxClassifier, w: np.ndarray, labels: list[str], work: Written, name: str) -> tuple[DataFrame, DataFrame]:
    """(gold, predicted) words (doc_id, pos, label) of the entities."""
    make = word_blocks(trained, labels, test)
    found = test.select("doc_id", "words", "tags").mapInArrow(lambda batches: (tg.predicted(x, model, w) for x in make(batches)), "doc_id bigint, pos int, y int, p int")
    found = work.save(found, name)
    label = lambda c: F.element_at(F.array(*[F.lit(x) for x in labels]), F.col(c) + 1)
    pick = lambda c: found.where(F.col(c) > 0).select("doc_id", "pos", label(c).alias("label"))
    return pick("y"), pick("p")


LABELS = ["O", *en.RULES]


def scored(train: DataFrame, test: DataFrame, trained: Trained, work: Written, name: str) -> tuple[float, float]:
    """(strict span F1, token F1) of a tagger fitted on ``train``."""
    model, w = tagger(train, trained, LABELS)
    gold, pred = tagged_words(test, trained, model, w, LABELS, work, f"{name}-found")
    strict = en.span_f1(en.runs_of(gold), en.runs_of(pred), by_label=False).first()
    token = en.span_f1(gold, pred, "token", by_label=False).first()
    return float(strict["f1"]) if strict else 0.0, float(token["f1"]) if token else 0.0


def tagged_documents(spark: SparkSession, d: str, work: Written) -> DataFrame:
    """Words and tags with language, split and fold, written once."""
    docs = table(spark, d, "documents")
    tagged = en.words_with_tags(docs).join(docs.select("doc_id", "lang"), "doc_id")
    return work.save(en.kfold(en.fixed_split(tagged, 0.592, "experiment"), 5, "experiment"), "tagged")


SETS = (("A", "lang = 'en'"), ("B", "lang <> 'en'"))


def model_grid(spark: SparkSession, d: str, models=MODELS, sets=SETS) -> DataFrame:
    """model, dataset, epsilons, strict and token F1, loss: shaped like the paper's comparison."""
    work = Written(spark, "models")
    # models that differ in private noise or in the third corpus alone share a vocabulary and the public stage
    same = lambda c: replace(c, name="", noise_multiplier=None, third_corpus=False)
    try:
        groups = {same(c): replace(c, third_corpus=any(x.third_corpus for x in models if same(x) == same(c))) for c in reversed(models)}
        tagged, *found = together(spark, [lambda: tagged_documents(spark, d, work), *[lambda c=c: prepare(spark, d, c, work, 1 / len(groups)) for c in groups.values()]])
        bases = dict(zip(groups, found, strict=True))
        later = max(1, sum(c.use_domain for c in models))

        def results(cfg: Config) -> list[tuple]:
            t, rows = finish(bases[same(cfg)], cfg, share=1 / later), []
            for dataset, where in sets:
                part = tagged.where(where)
                f1, token = scored(part.where("split = 'train'"), part.where("split = 'test'"), t, work, f"{cfg.name}-{dataset}")
                rows.append((cfg.name, dataset, float(t.epsilon_vocabulary), float(t.epsilon_training), f1, token, float(t.loss)))
            return rows

        out = [row for rows in together(spark, [lambda c=c: results(c) for c in models]) for row in rows]
    finally:
        work.close()
    return spark.createDataFrame(out, "model string, dataset string, epsilon_v double, epsilon_t double, f1 double, token_f1 double, loss double")


def cross_validate(spark: SparkSession, d: str, cfg: Config, k: int = 5) -> DataFrame:
    """model, fold, f1, token_f1: each fold of set A scored by a tagger of the others."""
    work = Written(spark, "folds")
    try:
        tagged, base = together(spark, [lambda: tagged_documents(spark, d, work).where(SETS[0][1]), lambda: prepare(spark, d, cfg, work)])
        t = finish(base, cfg)
        rows = together(spark, [lambda f=f: (cfg.name, f, *scored(tagged.where(F.col("fold") != f), tagged.where(F.col("fold") == f), t, work, f"fold{f}")) for f in range(1, k + 1)])
    finally:
        work.close()
    return spark.createDataFrame(rows, "model string, fold int, f1 double, token_f1 double")


def sweep(spark: SparkSession, d: str, what: str, values, cfg: Config = MODELS[-1], dataset: str = "A") -> DataFrame:
    """sweep, value, sigma, updates, epsilon, F1, loss for noise, epochs, batch, or batch with noise as its root."""
    return sweeps(spark, d, [(what, v) for v in values], cfg, dataset)


def sweeps(spark: SparkSession, d: str, points, cfg: Config = MODELS[-1], dataset: str = "A") -> DataFrame:
    """All points (what, value) share the vocabulary and the public stage; only the private stage and the tagger differ.

    Points that differ in epochs alone share the private stage too, as far as both go.
    """
    work = Written(spark, "sweep")
    try:
        tagged, base = together(spark, [lambda: tagged_documents(spark, d, work).where(dict(SETS)[dataset]), lambda: prepare(spark, d, cfg, work)])

        def config(what: str, v) -> Config:
            batch = lambda: ShardPlan(cfg.plan.shards, int(v) // (cfg.plan.shards * cfg.plan.passes), cfg.plan.passes)
            return {
                "noise": lambda: replace(cfg, noise_multiplier=float(v)),
                "epochs": lambda: replace(cfg, epochs=float(v)),
                "batch": lambda: replace(cfg, plan=batch()),
                "batch_root": lambda: replace(cfg, plan=batch(), noise_multiplier=ac.sqrt_batch_sigma(cfg.noise_multiplier, v, cfg.plan.batch_size)),
            }[what]()

        # points that differ in epochs alone are one run; shares of the cores by what a run trains on, so that all end at about one time
        configs, runs = [config(*p) for p in points], {}
        for i, c in enumerate(configs):
            runs.setdefault(replace(c, epochs=0.0), []).append(i)
        epochs = sum(max(configs[i].epochs for i in same) for same in runs.values())

        def results(same: list[int]) -> list[tuple]:
            c, *more = [configs[i] for i in same]
            share = max(x.epochs for x in (c, *more)) / epochs
            models = finish_at(base, c, [x.epochs for x in (c, *more)], share=share) if more else [finish(base, c, share=share)]
            return together(spark, [lambda i=i, t=t: (i, result(*points[i], configs[i], t)) for i, t in zip(same, models, strict=True)])

        def result(what: str, v, c: Config, t: Trained) -> tuple:
            f1, token = scored(tagged.where("split = 'train'"), tagged.where("split = 'test'"), t, work, f"{what}-{v}")
            return what, float(v), float(c.noise_multiplier), t.stages[-1][2], float(t.epsilon_training), f1, token, float(t.loss)

        found = dict(x for part in together(spark, [lambda same=same: results(same) for same in runs.values()]) for x in part)
        rows = [found[i] for i in range(len(points))]
    finally:
        work.close()
    return spark.createDataFrame(rows, "sweep string, value double, sigma double, updates int, epsilon double, f1 double, token_f1 double, loss double")


def ablation_grid(spark: SparkSession, d: str, dataset: str = "A") -> DataFrame:
    """Private or plain vocabulary by private or plain training: what each costs alone."""
    work = Written(spark, "ablation")
    try:
        tagged, *bases = together(spark, [lambda: tagged_documents(spark, d, work).where(dict(SETS)[dataset]), *[lambda p=p: prepare(spark, d, Config(f"vocabulary-{p}", private_vocabulary=p), work, 1 / 2) for p in (False, True)]])

        def result(private_vocabulary: bool, sigma: float | None) -> tuple:
            t = finish(bases[private_vocabulary], Config("ablation", private_vocabulary=private_vocabulary, noise_multiplier=sigma), share=1 / 4)
            f1, token = scored(tagged.where("split = 'train'"), tagged.where("split = 'test'"), t, work, f"{private_vocabulary}-{sigma}")
            return private_vocabulary, sigma is not None, len(t.vocab), float(t.epsilon_vocabulary), float(t.epsilon_training), f1, token, float(t.loss)

        rows = together(spark, [lambda p=p, s=s: result(p, s) for p in (False, True) for s in (None, 2.72)])
    finally:
        work.close()
    return spark.createDataFrame(rows, "private_vocabulary boolean, private_training boolean, n_pieces int, epsilon_v double, epsilon_t double, f1 double, token_f1 double, loss double")


def injected_places(corpus: DataFrame, canaries: DataFrame) -> DataFrame:
    """canary_id, ids, at: each canary where it stands in the corpus of ``inject_all``, with the place of its secret."""
    rows = corpus.select("words", F.explode("canary_ids").alias("canary_id")).join(F.broadcast(canaries.select("canary_id", "pieces", "secret_pos")), "canary_id")
    k = F.size("pieces")
    starts = F.filter(F.sequence(F.lit(0), F.size("words") - k), lambda i: F.slice(F.col("words"), i + 1, k) == F.col("pieces"))
    return rows.select("canary_id", F.col("words").alias("ids"), (starts[0] + F.col("secret_pos")).alias("at"))


def trained_exposure(spark: SparkSession, d: str, patterns=("HS", "HSH", "HSHH", "HSSH"), probs=(0.003, 0.03, 0.2), batches=(256, 512), steps=(12, 48), per_cell: int = 2, sigma: float = 2.72, cfg: Config = MODELS[-1]) -> DataFrame:
    """model, pattern, p, batch, steps, occurrences, mean_rank, bits: a plain and a private model trained on the same injected examples.

    Every injected example is scored: its secret is masked where it stands, the hints and the rest stay. One run
    of the most steps gives all step counts.
    """
    work, out = Written(spark, "exposure"), []
    try:
        _, domain, _ = corpora(spark, d)
        examples = build_examples(domain, tuple_words=cfg.tuple_words)
        vocab, _ = vocabulary(examples, cfg, work)
        n_special, v = len(vocab.specials), len(vocab)
        pieces = spark.range(n_special, v).select(F.col("id").cast("int").alias("word"))
        tokens = vo.tokenize(examples, vocab).withColumnRenamed("ids", "words")
        can = work.save(cn.make_canaries(spark, pieces, patterns, probs, per_cell, key=cfg.key), "canaries")
        corpus = work.save(cn.inject_all(tokens, can, cfg.key, 1 << 20), "corpus")
        rows = work.save(mk.make_masked(corpus.select("example_id", F.col("words").alias("ids")), 0.15, cfg.key, vocab.index["[MASK]"], v).where(F.size("positions") > 0), "masked")
        places, seen, n = work.save(injected_places(corpus, can), "places"), cn.corpus_occurrences(corpus), rows.count()
        # a control is in no example: it is scored alone, between its hints
        alone = can.where("p = 0").select("canary_id", F.col("pieces").alias("ids"), F.col("secret_pos").alias("at"))
        places = places.unionByName(alone)
        model = LogLinearMaskedLM(v, cfg.width, mask_id=vocab.index["[MASK]"])
        for name, privacy in (("plain", None), ("private", Privacy(cfg.clip_norm, sigma, cfg.key))):
            for b in batches:
                held: dict[int, np.ndarray] = {}
                keep = lambda step, w, held=held: held.update({step + 1: w}) if step + 1 in steps else None
                plan = ShardPlan(cfg.plan.shards, b // (cfg.plan.shards * cfg.plan.passes), cfg.plan.passes)
                tr.fit(rows, model, tr.masked_examples, plan=plan, updates=max(steps), optimizer=AdamW(cfg.lr, 0.0), privacy=privacy, n_examples=max(1, n), sampler="poisson", key=cfg.key, delta=cfg.delta, at_step=keep)
                for at, w in held.items():
                    mean = tr.secret_ranks(places, model, w).groupBy("canary_id").agg(F.avg("secret_rank").alias("secret_rank"))
                    ranks = mean.join(can.select("canary_id", "pattern", "p"), "canary_id").join(seen, "canary_id", "left")
                    by = ranks.groupBy("pattern", "p").agg(F.avg("secret_rank").alias("mean_rank"), F.avg(F.coalesce("occurrences", F.lit(0))).alias("occurrences"))
                    out += [(name, r["pattern"], r["p"], b, at, float(r["occurrences"]), r["mean_rank"], math.log2(v) - math.log2(r["mean_rank"])) for r in by.collect()]
    finally:
        work.close()
    return spark.createDataFrame(out, "model string, pattern string, p double, batch int, steps int, occurrences double, mean_rank double, bits double")


def exposure_curve(spark: SparkSession, d: str, probs=(0.001, 0.01, 0.05, 0.2), sigma: float = 10.0, per_cell: int = 2) -> DataFrame:
    """model, pattern, p, occurrences, bits: plain and private count models on one injected corpus."""
    ex = build_examples(table(spark, d, "documents").select("doc_id", "text"))
    words = written(hi.suppress(hi.add_noise(hi.sum_votes(ex), "curve", "words", 4.0), 30.0).select("word"), "words")
    can = written(cn.make_canaries(spark, words, probs=probs, per_cell=per_cell, key="curve"), "canaries")
    # texts are split and filled once; only pairs beside a hint are kept of them, for both models
    items = written(hint_items(cn.inject_all(ex, can, "curve"), contexts_of(can), ("canary_ids",)), "items")
    n, seen = words.count(), cn.corpus_occurrences(items)
    curves = []
    for name in ("plain", "private"):
        lm = CountMaskedLM.fit_items(items, words) if name == "plain" else CountMaskedLM.fit_private_items(items, words, sigma, 1e-6, "curve", "pairs")[0]
        lm = CountMaskedLM(written(lm.pairs, "pairs"), words)
        ranks = lm.ranks(contexts_of(can), n).join(can.select(F.col("canary_id").alias("context"), "canary_id", "pattern", "p"), "context")
        ranks = written(ranks.join(seen, "canary_id", "left"), "ranks")
        by = cn.exposure(ranks, n, ["pattern", "p"])
        occ = ranks.groupBy("pattern", "p").agg(F.avg(F.coalesce("occurrences", F.lit(0))).alias("occurrences"))
        curves.append(by.join(occ, ["pattern", "p"]).withColumn("model", F.lit(name)))
    return curves[0].unionByName(curves[1]).select("model", "pattern", "p", "occurrences", "mean_rank", "bits")


@query()
def vocab_comparison(spark, d):
    """Vocabulary sizes from the private and the plain histogram under one piece threshold, and from public text."""
    work, rows = Written(spark, "vocabularies"), []
    try:
        public, domain, _ = corpora(spark, d)
        for name, texts, private in (("private", domain, True), ("plain", domain, False), ("public", public, False)):
            v, eps = vocabulary(build_examples(texts, tuple_words=64), Config(name, private_vocabulary=private), work)
            rows.append((name, len(v), float(eps)))
    finally:
        work.close()
    return spark.createDataFrame(rows, "histogram string, n_pieces long, epsilon double")


@query()
def three_stage_training(spark, d):
    """The three stages with snapshots and one ledger: pieces, examples and updates of each stage, cost, and both charges with their total."""
    path = f"{shared_root(spark)}/run-{uuid.uuid4().hex}"
    t = three_stage(spark, d, MODELS[-1], path)
    spent = {r["stage"]: r for r in le.report(t.ledger).collect()}
    rows = [(name, len(t.vocab), n, updates, float(t.costs.get(name, {}).get("gathered_mb", 0.0)), float(spent["training"]["epsilon"]) if name == "domain" else 0.0, float(t.loss) if name == t.stages[-1][0] else None) for name, n, updates in t.stages]
    rows.append(("vocabulary", len(t.vocab), None, None, None, float(spent["vocabulary"]["epsilon"]), None))
    rows.append(("total", len(t.vocab), None, None, None, float(spent[None]["epsilon"]), None))
    return spark.createDataFrame(rows, "stage string, n_pieces long, n_examples long, updates int, gathered_mb double, epsilon double, loss double")


@query()
def model_comparison(spark, d):
    return model_grid(spark, d)


@query()
def fold_scores(spark, d):
    """Mean and spread over five folds, for the strong private model."""
    s = cross_validate(spark, d, MODELS[-1])
    return en.fold_summary(s, ["model"])


@query()
def sweep_noise(spark, d):
    return sweep(spark, d, "noise", (0.5, 1.0, 2.72, 8.0))


@query()
def sweep_epochs(spark, d):
    return sweep(spark, d, "epochs", (0.5, 1.0, 2.0))


@query()
def sweep_batch(spark, d):
    """Batch size with the noise multiplier fixed, and with it growing as the root of the batch."""
    return sweeps(spark, d, [*(("batch", b) for b in (256, 512, 1024)), *(("batch_root", b) for b in (256, 1024))])


@query()
def vocabulary_training_ablation(spark, d):
    return ablation_grid(spark, d)


@query()
def exposure_trained(spark, d):
    return trained_exposure(spark, d)


@query()
def other_domains(spark, d):
    """The three stages with conversations and with pages as the domain.

    An update of either is dealt to all cores: its tasks leave most of them free, and one domain ends long before the other.
    """

    def result(domain: str) -> tuple:
        t = three_stage(spark, d, replace(MODELS[-1], name=domain, domain=domain, piece_votes=60.0))
        return domain, len(t.vocab), t.stages[-1][1], float(t.epsilon_vocabulary), float(t.epsilon_training), float(t.loss)

    rows = together(spark, [lambda x=x: result(x) for x in ("conversations", "pages")])
    return spark.createDataFrame(rows, "domain string, n_pieces long, n_examples long, epsilon_v double, epsilon_t double, loss double")


@query()
def exposure_vs_occurrences(spark, d):
    return exposure_curve(spark, d)


@query()
def shard_equivalence(spark, d):
    """Variance of the per-shard and the central noise, and equality of the noiseless sums."""
    from dpcorpus.lm.optim import noisy_mean

    rows = table(spark, d, "embeddings").select(F.col("embedding").cast("array<double>").alias("x"), F.col("label").alias("y"))
    model, dim = SoftmaxClassifier(64, 10), 650
    total, _, n = tr.partial_sums(rows, model, np.zeros(dim), tr.dense_examples, 0.01)
    again, _, _ = tr.partial_sums(rows.repartition(7), model, np.zeros(dim), tr.dense_examples, 0.01)
    out = []
    for shards, passes in ((1, 1), (4, 2), (16, 8)):
        plan = ShardPlan(shards, 1, passes)
        a = noisy_mean(total, n, Privacy(0.01, 1.0, "eq", "per_shard"), plan, 0) - total / n
        b = noisy_mean(total, n, Privacy(0.01, plan.sigma(1.0), "eq"), plan, 0) - total / n
        expected = plan.sigma(1.0) * 0.01 / n
        out.append((shards, passes, float(np.abs(total - again).max()), float(a.std() / expected), float(b.std() / expected)))
    return spark.createDataFrame(out, "shards int, passes int, sum_difference double, per_shard_sd double, central_sd double")


SHARDED = [(s, t, 2.72 / math.sqrt(s * t) if s * t > 64 else 0.5) for s, t in ((16, 1), (64, 4), (256, 32))]


@query(f"""WITH n AS (SELECT greatest({tuples_sql(32)}, 2) AS n), g AS (SELECT id, shards, passes, CAST(ceil(n / 640.0::DOUBLE) AS BIGINT) AS batch, n, sigma, updates
FROM (VALUES {", ".join(f"({i}, {s}, {t}, {sigma * math.sqrt(s * t)!r}::DOUBLE, 100), ({i + 10}, {s}, {t}, {sigma!r}::DOUBLE, 100)" for i, (s, t, sigma) in enumerate(SHARDED))}) v(id, shards, passes, sigma, updates), n),
{renyi_sql('g', 1e-8)} SELECT a.shards, a.passes, round(x.epsilon, 4) AS epsilon, round(y.epsilon, 4) AS epsilon_ignoring_shards
FROM g a JOIN e x ON a.id = x.id JOIN e y ON a.id + 10 = y.id""")
def sharding_overlooked(spark, d):
    """Epsilon with the effective multiplier and as it looks without it, for batches of a 640th of the documents' tuples of 32 words."""
    n, rows = max(2, tuple_counts(spark, d, 32).first()["t32"]), []
    for shards, passes, sigma in SHARDED:
        c = ac.compare_sharding(n, math.ceil(n / 640), sigma, shards, passes, 100, 1e-8)
        rows.append((shards, passes, round(c["effective"], 4), round(c["ignoring_shards"], 4)))
    return spark.createDataFrame(rows, "shards int, passes int, epsilon double, epsilon_ignoring_shards double")


def _z(item: str) -> str:
    u = [f"((('0x' || substr(sha256('fixed|conversations|{k}|' || {item}), 1, 13))::BIGINT + 1) / 4503599627370497.0)" for k in (1, 2)]
    return f"(sqrt(-2 * ln({u[0]})) * cos(2 * pi() * {u[1]}))"


CONVERSATIONS = ca.general_bound(4.0, 1e-6, 16.0, 1.0, 256, allow_large_epsilon=True)


@query(f"""WITH w AS (SELECT DISTINCT conv_id, unnest({WORDS}) AS w FROM conversations), k AS (SELECT w, row_number() OVER (PARTITION BY conv_id ORDER BY sha256(w), w) AS r FROM w),
v AS (SELECT w AS word, count(*) AS votes FROM k WHERE r <= 256 GROUP BY 1) SELECT word, round(votes + 4.0 * {_z('word')}, 6) AS noisy FROM v WHERE votes + 4.0 * {_z('word')} >= {CONVERSATIONS.threshold!r}""")
def other_domain_vocabulary(spark, d):
    """The release on conversations, a conversation being the unit: at most 256 of its words vote."""
    w = table(spark, d, "conversations").select("conv_id", F.explode(split_words(F.col("text"))).alias("w")).distinct()
    units = w.groupBy("conv_id").agg(F.slice(F.array_sort(F.transform(F.collect_list("w"), lambda x: F.struct(F.sha2(x, 256).alias("h"), x.alias("w")))), 1, 256).alias("x"))
    ex = units.select(F.col("conv_id").cast("string").alias("example_id"), F.col("x.w").alias("words"))
    return hi.release_histogram(ex, sigma=4.0, delta=1e-6, release_id="conversations", key="fixed", allow_large_epsilon=True).df.select("word", F.round("noisy", 6).alias("noisy"))
