"""Quality classifier by positive-unlabelled learning with the non-negative risk.

Trusted positives are the rows labelled 1; all texts, labels unseen, are the
unlabelled sample. With the logistic loss the unbiased risk is convex in a linear
score, so it is minimised by Newton steps whose sums (gradient, curvature and both parts of
the risk) are taken over all rows, one pass each; only these sums reach the driver. A step that
makes the negative part of the risk negative is halved back, as over-fitting shows there.

The class prior is estimated from the scores: where only positives score, the share of
unlabelled texts above a threshold is the prior times the share of positives, so the
least ratio of both over all thresholds bounds it from above. The model is then fitted again
with that prior.

Features are counts of a text's own characters, words and their repeats. No label, language,
source or id is an input of a score.

Edge cases: null and empty texts have the features of no words and are scored like any other; a
doc_id with several labels is positive if all are 1; labels without document, or null, are ignored;
without positives every score is the starting prior; repeated rows count each; an empty table gives
an empty result; other columns pass through.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dpcorpus.llm.common import Scratch, crc_of_id, only
from dpcorpus.llm.textkernels import combine, text_blocks, trim, word_table


def _mask(chars: str) -> np.ndarray:
    out = np.zeros(256, bool)
    out[np.frombuffer(chars.encode(), np.uint8)] = True
    return out


CLASSES = {
    "upper": _mask("ABCDEFGHIJKLMNOPQRSTUVWXYZ"),
    "lower": _mask("abcdefghijklmnopqrstuvwxyz"),
    "digit": _mask("0123456789"),
    "stop": _mask(".,;:"),
    "symbol": _mask("#*$%&|<>{}[]\\^~_=+@/"),
    "shout": _mask("!?"),
    "newline": _mask("\n"),
}
FEATURES = [*CLASSES, "blank", "log_words", "mean_word", "spread_word", "long_words", "distinct", "top_word", "echo", "trigrams", "symbol_word", "shout_word", "upper2", "symbol2", "trigrams2"]


#: Bytes of text whose words are held at once, but for a longer text.
BLOCK = 1 << 20
CLASS_OF = np.stack(list(CLASSES.values()), 1).astype(np.int64)


def _class_counts(text: np.ndarray) -> np.ndarray:
    """Bytes of each class, counted in strides."""
    total = np.zeros(256, np.int64)
    for a in range(0, len(text), BLOCK):
        total += np.bincount(text[a : a + BLOCK], minlength=256)
    return total @ CLASS_OF


def features(column: pa.Array) -> np.ndarray:
    """One row of numbers for each text."""
    out, j = np.zeros((len(column), len(FEATURES))), len(CLASSES)
    for row, end, data, offsets in text_blocks(column, BLOCK):
        hashes, lengths, last, first = word_table(data, offsets)
        grams = combine(hashes, 3)
        symbol, shout = CLASSES["symbol"][last], CLASSES["shout"][last]
        for i in range(end - row):
            x, a, b = out[row + i], first[i], first[i + 1]
            k, size = b - a, max(1, offsets[i + 1] - offsets[i])
            x[:j] = _class_counts(data[offsets[i] : offsets[i + 1]]) / size
            if k:
                own = lengths[a:b].astype(float)
                _, counts = np.unique(hashes[a:b], return_counts=True)
                x[j : j + 11] = (
                    1 - own.sum() / size,
                    np.log1p(k),
                    own.mean(),
                    own.std(),
                    (own > 25).mean(),
                    len(counts) / k,
                    counts.max() / k,
                    (hashes[a + 1 : b] == hashes[a : b - 1]).mean() if k > 1 else 0.0,
                    len(np.unique(grams[a : b - 2])) / (k - 2) if k > 2 else 1.0,
                    symbol[a:b].mean(),
                    shout[a:b].mean(),
                )
            x[j + 11 : j + 14] = np.sqrt(x[0]), np.sqrt(x[4]), x[j + 8] ** 2
    return out


@dataclass(frozen=True)
class Model:
    """Standardised linear score and its prior; log-odds of being of good quality."""

    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    prior: float

    def logits(self, x: np.ndarray) -> np.ndarray:
        # row by row, so that equal texts score alike in any batch
        return (np.clip((x - self.mean) / self.scale, -8, 8) * self.weights[1:]).sum(1) + self.weights[0]

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x), -50, 50)))


def _featurize(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        x = features(batch.column("text"))
        flat = pa.array(x.reshape(-1))
        lists = pa.ListArray.from_arrays(pa.array(np.arange(0, flat.__len__() + 1, x.shape[1] or 1), pa.int32()), flat)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), lists], ["doc_id", "x"])
    trim()


def _matrix(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    x = batch.column("x").flatten().to_numpy(zero_copy_only=False).reshape(len(batch), -1)
    return x, batch.column("positive").to_numpy(zero_copy_only=False)


def _sums(rows: DataFrame, size: int, of) -> np.ndarray:
    """Sum over all rows of a vector that ``of(x, positive)`` makes for a batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for batch in batches:
            if len(batch):
                total += of(*_matrix(batch))
        yield pa.RecordBatch.from_arrays([pa.array([total.tolist()], pa.list_(pa.float64()))], ["v"])

    found = rows.select("x", "positive").mapInArrow(run, "v array<double>")
    parts = found.select(F.posexplode("v").alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).collect()
    out = np.zeros(size)
    for r in parts:
        out[r["i"]] = r["v"]
    return out


def _fit_with(rows: DataFrame, base: Model, n_all: float, n_pos: float, prior: float, ridge: float, max_steps: int) -> Model:
    d = len(base.mean) + 1
    w, before, halved = base.weights.copy(), None, 0

    def of(model: Model):
        def sums(x: np.ndarray, positive: np.ndarray) -> np.ndarray:
            z = np.column_stack([np.ones(len(x)), np.clip((x - model.mean) / model.scale, -8, 8)])
            f = z @ model.weights
            s, soft = 1 / (1 + np.exp(-np.clip(f, -50, 50))), np.logaddexp(0, f)
            curve = (z * (s * (1 - s))[:, None]).T @ z
            return np.concatenate([curve.reshape(-1), s @ z, positive @ z, [soft.sum(), positive @ soft]])

        return sums

    for _ in range(max_steps):
        total = _sums(rows, d * d + 2 * d + 2, of(Model(base.mean, base.scale, w, prior)))
        negative = total[-2] / n_all - prior * total[-1] / n_pos
        if negative < 0 and before is not None:
            halved += 1
            w = (w + before) / 2
            if halved > 4:
                w = before
                break
            continue
        curve = total[: d * d].reshape(d, d) / n_all + ridge * np.eye(d)
        slope = (total[d * d : d * d + d] / n_all) - prior * total[d * d + d : d * d + 2 * d] / n_pos + ridge * w
        step = np.linalg.solve(curve, slope)
        step *= min(1.0, 4.0 / max(np.linalg.norm(step), 1e-12))
        before, w = w, w - step
        if np.linalg.norm(step) < 1e-3:
            break
    return Model(base.mean, base.scale, w, prior)


def estimate_prior(rows: DataFrame, model: Model, n_all: float, n_pos: float, bins: int = 400, least_share: float = 0.2) -> float:
    """Least ratio of the unlabelled to the positive share above a threshold.

    Only thresholds that keep ``least_share`` of the positives count, and the ratio is
    raised by its sampling error, else chance in a thin tail would decide.
    """

    def of(x: np.ndarray, positive: np.ndarray) -> np.ndarray:
        at = np.clip((model.logits(x) + 20) * bins / 40, 0, bins - 1).astype(int)
        return np.concatenate([np.bincount(at, minlength=bins), np.bincount(at, positive, bins)])

    total = _sums(rows, 2 * bins, of)
    u = np.cumsum(total[:bins][::-1]) / n_all
    p = np.cumsum(total[bins:][::-1]) / n_pos
    keep = p >= least_share
    ratio = u[keep] / p[keep] + np.sqrt(np.maximum(p[keep], 1e-9) / n_pos + u[keep] / n_all) / p[keep]
    return float(np.clip(ratio.min(), 0.05, 0.98)) if keep.any() else 0.5


def fit(docs: DataFrame, labels: DataFrame, folds: int = 5, held_out: int = 0, start_prior: float = 0.7, ridge: float = 1e-4, max_steps: int = 12) -> Model:
    """Fits on all texts; labels count only where crc32(doc_id) mod ``folds`` isn't ``held_out``."""
    work = Scratch(docs.sparkSession, "quality")
    known = only(labels, doc_id="bigint", quality="int").where((crc_of_id(F.col("doc_id")) % folds) != held_out)
    known = known.where("quality IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    rows = only(docs, doc_id="bigint", text="string").mapInArrow(_featurize, "doc_id bigint, x array<double>")
    rows = rows.join(known, "doc_id", "left").select("x", F.coalesce((F.col("quality") == 1).cast("double"), F.lit(0.0)).alias("positive"))
    rows = work.save(rows, "rows")
    k = len(FEATURES)
    total = _sums(rows, 2 * k + 2, lambda x, positive: np.concatenate([x.sum(0), (x * x).sum(0), [len(x), positive.sum()]]))
    n_all, n_pos = total[-2], total[-1]
    mean = total[:k] / max(n_all, 1)
    scale = np.sqrt(np.maximum(total[k : 2 * k] / max(n_all, 1) - mean**2, 1e-12))
    weights = np.zeros(k + 1)
    weights[0] = np.log(start_prior / (1 - start_prior))
    model = Model(mean, np.where(scale < 1e-5, 1.0, scale), weights, start_prior)
    if n_pos:
        first = _fit_with(rows, model, n_all, n_pos, start_prior, ridge, max_steps)
        prior = estimate_prior(rows, first, n_all, n_pos)
        model = _fit_with(rows, first, n_all, n_pos, prior, ridge, max_steps)
    work.close()
    return model


def score(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """The input's columns with score and predicted.

    Only the texts pass through Python; the other columns, and those named like the two, stay in the JVM.
    Columns of the input that are named score or predicted are replaced.
    """

    @F.arrow_udf(T.DoubleType())
    def scored(text: pa.Array) -> pa.Array:
        return pa.array(model.scores(features(text)))

    keep = [F.col(f"`{c}`") for c in docs.columns if c not in ("score", "predicted")]
    out = docs.select(*keep, scored(F.col("text").cast("string")).alias("score"))
    return out.withColumn("predicted", (F.col("score") >= threshold).cast("int"))
