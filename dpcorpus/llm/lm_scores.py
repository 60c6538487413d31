"""Language-model scores by deleted interpolation.

The probability of a word is a mixture of n-gram maximum-likelihood estimates of orders
1 to ``order`` and a uniform part. The weights depend on the bucket that the context falls
in: the longest context that was seen, and the power of two of its count. They are
learned by expectation-maximisation on held-out counts: each training text in turn is
deleted, so its events are predicted from the counts of all other texts.

Counts and texts meet without a row for each n-gram:

1. One scan turns texts into chunks: the sorted hashes of their words, and word numbers.
2. A chunk asks for its distinct n-grams, as compressed sorted runs dealt by hash range, with
   its own training counts. Each range sums the counts and answers every chunk with the
   totals of what it asked, in the order asked. A frequent n-gram is one entry of a run
   like any other, so none is hot.
3. Chunks meet their answers. A first walk collects the deleted events as a histogram over
   buckets and the rounded ratios of the estimates (half octaves); it goes to the driver,
   where the weights are learned. One of the ratios is always 1, so the histogram of order 3 has at most
   33 * 4 * 41**3 cells, whatever the corpus. A second walk scores all texts.

Words are runs without ASCII white space, A-Z lower-cased; each text ends with an end token.
A word's hash has 64 bits, that of a longer n-gram ``GRAM_BITS``.

Edge cases: null and empty texts are the end token alone; repeated rows count each; without
training texts all probability is uniform; an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm.common import Scratch, only, pieces
from dpcorpus.llm.textkernels import U64, Key, combine, mix, new_key, pack_counts, pack_sorted, text_blocks, unique_counts, unpack_counts, unpack_sorted, word_hashes

END, PAD = (mix(np.array([x], U64))[0] for x in (101, 202))
#: Words in a chunk; a longer text is a chunk by itself.
CHUNK_WORDS = 400_000
#: Bits of the hashes of n-grams of order 2 and up. Of D different n-grams about a share of
#: D / 2**GRAM_BITS meets another one by chance; single words keep all 64 bits.
GRAM_BITS = 48
#: Context counts from 2**TOP_BUCKET on share a bucket.
TOP_BUCKET = 15
#: Ratios of estimates are rounded to the nearest power of 2**(1/STEPS) for the learning of weights, and count as zero from 2**-(FLOOR/STEPS) on.
STEPS, FLOOR = 2, 40
#: Words whose n-grams of one order a hash range answers, in the mean.
RANGE_WORDS = 4_000_000


@dataclass(frozen=True)
class Chunk:
    """Texts as numbers of distinct words; ``sizes`` without the end token."""

    words: np.ndarray
    numbers: np.ndarray
    sizes: np.ndarray
    train: np.ndarray
    order: int

    def sequence(self) -> tuple[np.ndarray, np.ndarray]:
        """Hashes with pads and ends, and the place of each text's first event."""
        pads = max(self.order - 1, 0)
        length = self.sizes + 1 + pads
        begin = np.cumsum(length) - length
        seq = np.full(int(length.sum()), PAD, U64)
        first = begin + pads
        at = np.repeat(first - (np.cumsum(self.sizes) - self.sizes), self.sizes) + np.arange(len(self.numbers))
        seq[at] = self.words[self.numbers]
        seq[first + self.sizes] = END
        return seq, first

    def grams(self) -> Iterator[tuple[int, np.ndarray]]:
        """(order, keys) at each event; but for the highest order, also at the place before the first."""
        seq, first = self.sequence()
        pads = 1 if self.order > 1 else 0
        for j in range(1, self.order + 1):
            lead = pads if j < self.order else 0
            n = self.sizes + 1 + lead
            at = np.repeat(first - lead - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            keys = combine(seq, j)[at - j + 1] if len(at) else seq[:0]
            yield j, keys if j == 1 else keys >> U64(64 - GRAM_BITS)

    def rows(self, j: int) -> np.ndarray:
        """The text of each key of order j."""
        lead = 1 if self.order > 1 and j < self.order else 0
        return np.repeat(np.arange(len(self.sizes)), self.sizes + 1 + lead)


def _ranges(values: np.ndarray, parts: int, order: int) -> np.ndarray:
    """Bounds of the hash ranges in sorted keys of this order."""
    top = values >> U64((64 if order == 1 else GRAM_BITS) - 32)
    return np.searchsorted(top, [((p << 32) + parts - 1) // parts for p in range(parts + 1)])


STORE = "chunk bigint, doc_ids array<bigint>, sizes array<int>, train array<boolean>, n_words bigint, words binary, n_numbers bigint, numbers binary"


def _store(batches: Iterator[pa.RecordBatch], key: Key) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    chunk, held, size = TaskContext.get().partitionId() << 32, [], 0

    def flush() -> pa.RecordBatch:
        hashes = np.concatenate([h[0] for h in held])
        words, numbers = np.unique(hashes, return_inverse=True)
        values = [chunk, sum((h[2] for h in held), []), np.concatenate([h[1] for h in held]).tolist(), sum((h[3] for h in held), []), len(words), pack_sorted(words), len(numbers), pack_counts(numbers)]
        types = (pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.bool_()), pa.int64(), pa.binary(), pa.int64(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, types, strict=True)], [c.split()[0] for c in STORE.split(", ")])

    for batch in batches:
        ids, train = batch.column("doc_id").to_pylist(), batch.column("train").to_pylist()
        for a, b, data, offsets in text_blocks(batch.column("text")):
            hashes, first = word_hashes(data, offsets, key=key)
            held.append((hashes, np.diff(first), ids[a:b], train[a:b]))
            size += len(hashes) + b - a
            if size >= CHUNK_WORDS:
                yield flush()
                chunk, held, size = chunk + 1, [], 0
    if held:
        yield flush()


def _chunks(batch: pa.RecordBatch, order: int) -> Iterator[tuple[dict, Chunk]]:
    for i in range(len(batch)):  # row by row: a batch holds many chunks
        row = batch.slice(i, 1).to_pylist()[0]
        words, numbers = unpack_sorted(row["words"], row["n_words"]), unpack_counts(row["numbers"], row["n_numbers"])
        yield row, Chunk(words, numbers, np.array(row["sizes"], np.int64), np.array(row["train"], bool), order)


def _ask(order: int, parts: int):
    types = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, chunk in _chunks(batch, order):
                for j, keys in chunk.grams():
                    values, counts = unique_counts(keys, chunk.train[chunk.rows(j)])
                    at = _ranges(values, parts, j)
                    out = [(j, p, row["chunk"], b - a, pack_sorted(values[a:b]), pack_counts(counts[a:b])) for p, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True)) if b > a]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], ["order_no", "part", "chunk", "m", "keys", "counts"])

    return run


def _answer(table: pa.Table) -> pa.Table:
    """Totals of one hash range and order, for each chunk that asked; chunk -1: sums of the range."""
    chunks, sizes = table["chunk"].to_pylist(), table["m"].to_pylist()
    keys = [unpack_sorted(x, m) for x, m in zip(table["keys"].to_pylist(), sizes, strict=True)]
    values, totals = unique_counts(np.concatenate(keys), np.concatenate([unpack_counts(x, m) for x, m in zip(table["counts"].to_pylist(), sizes, strict=True)]))
    answers = [pack_counts(totals[np.searchsorted(values, k)]) for k in keys]
    real = values != combine(np.array([PAD], U64), 1)[0]  # only sums of order 1 are read
    k, j, p = len(chunks) + 1, table["order_no"][0].as_py(), table["part"][0].as_py()
    return pa.table(
        {
            "order_no": pa.array([j] * k, pa.int32()),
            "part": pa.array([p] * k, pa.int32()),
            "chunk": pa.array([*chunks, -1], pa.int64()),
            "m": pa.array([*sizes, int(((totals > 0) & real).sum())], pa.int64()),
            "total": pa.array([*[0] * len(chunks), int(totals[real].sum())], pa.int64()),
            "counts": pa.array([*answers, None], pa.binary()),
        }
    )


@dataclass(frozen=True)
class Totals:
    tokens: int
    distinct: int


def _counts(row: dict, chunk: Chunk, deleted: bool) -> list[np.ndarray]:
    """For each order, the training count of the n-gram at each place; order by order, to keep little at once.

    With ``deleted``, the counts are those of all other texts.
    """
    out = []
    for j, keys in chunk.grams():
        _, number = np.unique(keys, return_inverse=True)
        parts = sorted((a for a in row["answers"] if a["order_no"] == j), key=lambda a: a["part"])
        total = np.concatenate([unpack_counts(a["counts"], a["m"]) for a in parts])
        c = total[number].astype(np.int64)
        if deleted:
            pairs = chunk.rows(j) * np.int64(len(total) + 1) + number
            _, inverse, own = np.unique(pairs, return_inverse=True, return_counts=True)
            c -= own[inverse]
        out.append(c)
    return out


def _estimates(chunk: Chunk, counts: list[np.ndarray], all_: Totals, deleted: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Event estimates (uniform, then orders 1 to n), buckets, texts, and unigram counts."""
    order = chunk.order
    n_tokens = np.full(len(chunk.sizes), all_.tokens, np.int64)
    if deleted:
        n_tokens = n_tokens - (chunk.sizes + 1)
    # events: all places but the one before each text's first
    n = chunk.sizes + 1
    lead = np.cumsum(n + 1) - (n + 1)
    event = np.repeat(lead + 1 - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
    text = np.repeat(np.arange(len(n)), n)
    at = [counts[j][event] if order > 1 and j < order - 1 else counts[j] for j in range(order)]
    before = [counts[j][event - 1] for j in range(order - 1)]
    p = np.zeros((order + 1, len(text)))
    p[0] = 1 / (all_.distinct + 1)
    p[1] = at[0] / np.maximum(n_tokens[text], 1)
    bucket = np.zeros(len(text), np.int64)
    for j in range(1, order):
        seen = before[j - 1] > 0
        p[j + 1] = np.where(seen, at[j] / np.maximum(before[j - 1], 1), 0)
        level = np.minimum(np.log2(np.maximum(before[j - 1], 1)).astype(np.int64), TOP_BUCKET)
        bucket = np.where(seen, 1 + (j - 1) * (TOP_BUCKET + 1) + level, bucket)
    return p, bucket, text, at[0]


def buckets(order: int) -> int:
    return 1 + (order - 1) * (TOP_BUCKET + 1)


def _events(order: int, all_: Totals):
    """Histogram of deleted events: bucket and, for each order, the octave of its estimate under the largest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, int] = {}
        for batch in batches:
            for row, chunk in _chunks(batch, order):
                p, bucket, text, _ = _estimates(chunk, _counts(row, chunk, deleted=True), all_, deleted=True)
                keep = chunk.train[text]
                p, bucket = p[:, keep], bucket[keep]
                if not len(bucket):
                    continue
                ratio = np.log2(np.maximum(p, 1e-300) / p.max(0))
                level = np.where(p > 0, np.minimum(np.rint(-ratio * STEPS), FLOOR), FLOOR).astype(np.int64)
                code = bucket
                for x in level:
                    code = code * (FLOOR + 1) + x
                for k, c in zip(*(x.tolist() for x in np.unique(code, return_counts=True)), strict=True):
                    held[k] = held.get(k, 0) + c
        yield pa.RecordBatch.from_arrays([pa.array(held.keys(), pa.int64()), pa.array(held.values(), pa.int64())], ["code", "n"])

    return run


def learn_weights(codes: np.ndarray, counts: np.ndarray, order: int, rounds: int = 60, prior: float = 0.5) -> np.ndarray:
    """(buckets, order + 1) mixture weights by expectation-maximisation over the histogram."""
    k, n = order + 1, buckets(order)
    levels, rest = np.zeros((len(codes), k)), codes.astype(np.int64).copy()
    for i in range(k - 1, -1, -1):
        levels[:, i] = rest % (FLOOR + 1)
        rest //= FLOOR + 1
    p, bucket = np.where(levels < FLOOR, 2.0 ** (-levels / STEPS), 0.0), rest
    weights = np.full((n, k), 1 / k)
    for b in range(n):  # orders whose context a bucket lacks have no say there
        seen = 0 if b == 0 else 1 + (b - 1) // (TOP_BUCKET + 1)
        weights[b, seen + 2 :] = 0
    allowed = weights > 0
    weights /= weights.sum(1, keepdims=True)
    for _ in range(rounds):
        share = weights[bucket] * p
        share *= (counts / np.maximum(share.sum(1), 1e-300))[:, None]
        total = np.stack([np.bincount(bucket, share[:, i], n) for i in range(k)], 1) + prior * allowed
        weights = total / total.sum(1, keepdims=True)
    return weights


SCORES = "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, base_score double, score double"


def _score(order: int, all_: Totals, weights: np.ndarray, deleted: bool):
    def mixture(row: dict, chunk: Chunk, without: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        p, bucket, text, own = _estimates(chunk, _counts(row, chunk, without), all_, without)
        return np.log10(np.maximum(np.einsum("ek,ke->e", weights[bucket], p), 1e-300)), text, own

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, chunk in _chunks(batch, order):
                logs, text, own = mixture(row, chunk, False)
                n = len(chunk.sizes)
                base = np.log10((own + 1) / (all_.tokens + all_.distinct + 1))
                sums = [np.bincount(text, x, n) for x in (own > 0, base, logs)]
                columns = [pa.array(row["doc_ids"], pa.int64()), pa.array(~chunk.train), pa.array(chunk.sizes + 1), pa.array(sums[0].astype(np.int64)), pa.array(sums[1]), pa.array(sums[2])]
                if deleted:
                    alone = np.bincount(text, mixture(row, chunk, True)[0], n)
                    columns.append(pa.array(np.where(chunk.train, alone, sums[2])))
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score", *(["deleted_score"] if deleted else [])])

    return run


def score(docs: DataFrame, train, order: int = 3, deleted: bool = False) -> DataFrame:
    """One row for each document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    ``train`` is a boolean column over doc_id: whether the model may learn from the row. A training text's score
    counts itself, so it is far higher than that of an unseen text; ``deleted`` adds deleted_score, for which each
    training text's own counts are taken away: that column can be compared over all texts.
    """
    spark = docs.sparkSession
    work = Scratch(spark, "lm-scores")
    rows = only(docs, doc_id="bigint", text="string").select("doc_id", "text", F.coalesce(train, F.lit(True)).alias("train"))
    store = work.save(rows.mapInArrow(partial(_store, key=new_key()), STORE), "store")
    words = store.agg(F.sum("n_numbers")).first()[0] or 0
    parts = max(pieces(spark), -(-words // RANGE_WORDS))
    asked = store.mapInArrow(_ask(order, parts), "order_no int, part int, chunk bigint, m bigint, keys binary, counts binary")
    answers = asked.repartition(parts, "order_no", "part").groupBy("order_no", "part").applyInArrow(_answer, "order_no int, part int, chunk bigint, m bigint, total bigint, counts binary")
    answers = work.save(answers, "answers")
    sums = answers.where("chunk = -1 AND order_no = 1").agg(F.sum("total").alias("n"), F.sum("m").alias("v")).first()
    all_ = Totals(sums["n"] or 0, sums["v"] or 0)
    packed = answers.where("chunk >= 0").groupBy("chunk").agg(F.collect_list(F.struct("order_no", "part", "m", "counts")).alias("answers"))
    answered = work.save(store.join(packed, "chunk"), "answered")
    work.drop("store", "answers")
    events = answered.mapInArrow(_events(order, all_), "code bigint, n bigint").groupBy("code").agg(F.sum("n").alias("n")).toArrow()
    weights = learn_weights(events["code"].to_numpy(), events["n"].to_numpy().astype(float), order)
    out = work.save(answered.mapInArrow(_score(order, all_, weights, deleted), SCORES + (", deleted_score double" if deleted else "")), "scores")
    work.drop("answered")
    return out.withColumn("train_tokens", F.lit(all_.tokens).cast("bigint"))
