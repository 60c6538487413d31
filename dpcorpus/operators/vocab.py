"""Sub-word vocabularies trained on released histograms, and their tokenizer.

Training is post-processing of a release, so it costs no privacy; alphabets come from the
released words only. Pieces that continue a word carry the mark ``##``.
"""

from __future__ import annotations

import heapq
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

MARK = "##"
SPECIALS = ("[PAD]", "[UNK]", "[CLS]", "[SEP]", "[MASK]")
#: Released words up to which training runs on the driver; above, the same rounds are DataFrame passes.
DRIVER_WORDS = 200_000
#: Votes are counted in whole parts of this size, so sums do not depend on their order.
VOTE_PARTS = 1 << 20


@dataclass(frozen=True)
class Vocabulary:
    """Ordered pieces, special ones first."""

    pieces: tuple[str, ...]
    specials: tuple[str, ...] = SPECIALS
    index: dict[str, int] = field(default_factory=dict, compare=False, repr=False)

    def __post_init__(self):
        self.index.update({p: i for i, p in enumerate((*self.specials, *self.pieces))})

    def __len__(self) -> int:
        return len(self.index)

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(p, i, p.startswith(MARK)) for p, i in self.index.items()]
        return spark.createDataFrame(rows, "piece string, piece_id int, is_continuation boolean")

    def segment(self, word: str, max_chars: int = 100) -> list[int]:
        """Greedy longest match; the unknown piece if no cover exists."""
        unknown = [self.index[self.specials[1]]] if len(self.specials) > 1 else []
        if len(word) > max_chars:
            return unknown
        out, a = [], 0
        while a < len(word):
            for b in range(len(word), a, -1):
                piece = self.index.get((MARK if a else "") + word[a:b])
                if piece is not None:
                    out.append(piece)
                    a = b
                    break
            else:
                return unknown
        return out


FILE = "piece string, piece_id int, is_continuation boolean"


def write_vocabulary(spark: SparkSession, vocab: Vocabulary, path: str, fmt: str = "json") -> None:
    """One file of (piece, piece_id, is_continuation), to exchange vocabularies."""
    writer = vocab.to_df(spark).coalesce(1).write.mode("errorifexists")
    writer.option("header", True).csv(path) if fmt == "csv" else writer.format(fmt).save(path)


def read_vocabulary(spark: SparkSession, path: str, fmt: str = "json", specials: tuple[str, ...] = SPECIALS) -> Vocabulary:
    reader = spark.read.schema(FILE)
    df = reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)
    pieces = [r["piece"] for r in df.orderBy("piece_id").toLocalIterator()]
    return Vocabulary(tuple(pieces[len(specials) :]), specials)


def symbols(word: str) -> list[str]:
    return [word[0], *[MARK + c for c in word[1:]]] if word else []


def _joined(a: str, b: str) -> str:
    return a + b.removeprefix(MARK)


def merge_trainer(hist: DataFrame, vocab_size: int, min_pair: float = 2, score: str = "likelihood", specials: tuple[str, ...] = SPECIALS, trace: list | None = None) -> Vocabulary:
    """Bottom-up merges of the best neighbouring pair until the vocabulary is full.

    ``likelihood`` scores a pair by its count over the product of its parts' counts,
    ``count`` by its count alone. The release must fit the driver (``DRIVER_WORDS``); larger
    ones use ``threshold_trainer``, whose rounds are DataFrame passes.
    """
    n = hist.count()
    if n > DRIVER_WORDS:
        raise ValueError(f"{n} released words; use threshold_trainer")
    counts = {r["word"]: float(r["noisy"]) for r in hist.select("word", "noisy").toLocalIterator() if r["word"]}
    words = [(symbols(w), c) for w, c in sorted(counts.items())]
    parts, pairs, where = Counter(), Counter(), defaultdict(set)
    for k, (s, c) in enumerate(words):
        for x in s:
            parts[x] += c
        for p in zip(s, s[1:], strict=False):
            pairs[p] += c
            where[p].add(k)

    def value(p: tuple[str, str]) -> float:
        return pairs[p] / (parts[p[0]] * parts[p[1]]) if score == "likelihood" else pairs[p]

    heap = [(-value(p), p) for p in pairs]
    heapq.heapify(heap)
    found = sorted(parts)
    while heap and len(found) + len(specials) < vocab_size:
        negative, p = heapq.heappop(heap)
        if pairs[p] < min_pair or p not in where:
            continue
        if abs(-negative - value(p)) > 1e-12 * max(1.0, -negative):
            heapq.heappush(heap, (-value(p), p))  # its parts changed meanwhile
            continue
        new = _joined(*p)
        if new not in parts:
            found.append(new)
        if trace is not None:
            trace.append((p, -negative))
        changed = set()
        for k in sorted(where.pop(p)):
            old, c = words[k]
            merged, i = [], 0
            while i < len(old):
                if i + 1 < len(old) and (old[i], old[i + 1]) == p:
                    merged.append(new)
                    i += 2
                else:
                    merged.append(old[i])
                    i += 1
            for x in old:
                parts[x] -= c
            for x in merged:
                parts[x] += c
            for q in zip(old, old[1:], strict=False):
                pairs[q] -= c
                where[q].discard(k)
                changed.add(q)
            for q in zip(merged, merged[1:], strict=False):
                pairs[q] += c
                where[q].add(k)
                changed.add(q)
            words[k] = (merged, c)
        for q in changed - {p}:
            if pairs[q] >= min_pair:
                heapq.heappush(heap, (-value(q), q))
    return Vocabulary(tuple(found), specials)


def marked(word: Column, start: Column, length: Column) -> Column:
    piece = F.substring(word, start, length)
    return F.when(start > 1, F.concat(F.lit(MARK), piece)).otherwise(piece)


def _cut(df: DataFrame, votes: str, max_piece: int) -> DataFrame:
    """piece, n_chars, votes: the substrings of each word that start at one of its ``starts`` (from 1)."""
    cut = df.select("word", votes, F.explode("starts").alias("a"))
    cut = cut.select("word", votes, "a", F.explode(F.sequence(F.lit(1), F.least(F.length("word") - F.col("a") + 1, F.lit(max_piece)))).alias("k"))
    return cut.select(marked(F.col("word"), F.col("a"), F.col("k")).alias("piece"), F.col("k").alias("n_chars"), F.col(votes).alias("votes"))


def substrings(hist: DataFrame, max_piece: int = 20) -> DataFrame:
    """piece, n_chars, votes: every substring of every word with its summed votes; one shuffle."""
    n = F.length("word")
    cut = _cut(hist.where(n > 0).select("word", "noisy", F.sequence(F.lit(1), n).alias("starts")), "noisy", max_piece)
    return cut.groupBy("piece", "n_chars").agg(F.sum("votes").alias("votes"))


def segment_starts(word: str, vocab: Vocabulary, by_id: dict[int, str]) -> list[int]:
    """Where the pieces of a word start; a word without a cover is one piece."""
    starts, at = {0}, 0
    for i in vocab.segment(word):
        starts.add(at)
        at += len(by_id[i].removeprefix(MARK)) if i >= len(vocab.specials) else len(word)
    return sorted(starts)


def _with_starts(words: DataFrame, vocab: Vocabulary) -> DataFrame:
    """word, parts and the starts (from 1) of its pieces; the vocabulary travels as a broadcast."""
    shared = words.sparkSession.sparkContext.broadcast(vocab)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab = shared.value
        by_id = {i: p for p, i in vocab.index.items()}
        for batch in batches:
            starts = [[a + 1 for a in segment_starts(w, vocab, by_id)] for w in batch.column("word").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("word"), batch.column("parts"), pa.array(starts, pa.list_(pa.int32()))], ["word", "parts", "starts"])

    return words.mapInArrow(run, "word string, parts bigint, starts array<int>")


def _kept(counts: dict[str, int], least: float) -> dict[str, int]:
    """Pieces whose votes reach ``least`` once every longer piece has taken its own from its prefixes."""
    kept: dict[str, int] = {}
    for p in sorted(counts, key=lambda x: (-len(x.removeprefix(MARK)), x)):
        if counts[p] >= least:
            kept[p] = counts[p]
            head, body = (MARK, p[len(MARK) :]) if p.startswith(MARK) else ("", p)
            for b in range(1, len(body)):
                if head + body[:b] in counts:
                    counts[head + body[:b]] -= kept[p]
    return kept


def _driver_counts(rows: list[tuple[str, int]], vocab: Vocabulary | None, max_piece: int) -> dict[str, int]:
    counts: Counter = Counter()
    by_id = {i: p for p, i in vocab.index.items()} if vocab else {}
    for w, c in rows:
        for a in range(len(w)) if vocab is None else segment_starts(w, vocab, by_id):
            for b in range(a + 1, min(len(w), a + max_piece) + 1):
                counts[(MARK if a else "") + w[a:b]] += c
    return counts


def _frame_counts(words: DataFrame, vocab: Vocabulary | None, max_piece: int, least: float) -> dict[str, int]:
    """The round's substrings with at least ``least`` votes.

    Votes are only ever taken away, so what has fewer is never kept. What has enough is kept or
    is the prefix of a kept piece: at most ``max_piece`` rows for each piece of the result.
    """
    starts = words.withColumn("starts", F.sequence(F.lit(1), F.length("word"))) if vocab is None else _with_starts(words, vocab)
    counts = _cut(starts, "parts", max_piece).groupBy("piece").agg(F.sum("votes").alias("votes"))
    if least > 0:
        counts = counts.where(F.col("votes") >= least)
    return {r["piece"]: r["votes"] for r in counts.collect()}


def threshold_trainer(hist: DataFrame, vocab_size: int | None = None, threshold: float | None = None, rounds: int = 3, max_piece: int = 20, specials: tuple[str, ...] = SPECIALS) -> Vocabulary:
    """Top-down: pieces are substrings with votes over a threshold; few wide passes.

    Each round segments the words by the pieces so far and recounts the substrings that
    start at a segment's start. Longer pieces take their votes from their own prefixes, so
    a prefix stays only for what is left. With ``vocab_size`` the threshold is bisected.

    Releases over ``DRIVER_WORDS`` are segmented and counted as DataFrames, a pass a round, with
    the same result; only pieces, candidates and letters reach the driver.
    """
    words = hist.where(F.length("word") > 0).select("word", F.round(F.col("noisy") * VOTE_PARTS).cast("bigint").alias("parts"))
    words = words.persist()
    try:
        if words.count() <= DRIVER_WORDS:
            rows = [(r["word"], r["parts"]) for r in words.toLocalIterator()]
            letters = sorted({x for w, _ in rows for x in symbols(w)})
            count = lambda vocab, least: _driver_counts(rows, vocab, max_piece)
            top = lambda: (max((c for _, c in rows), default=VOTE_PARTS), max((len(w) for w, _ in rows), default=1))
        else:
            places = F.explode(F.sequence(F.lit(1), F.length("word"))).alias("a")
            cut = words.select("word", places).select(marked(F.col("word"), F.col("a"), F.lit(1)).alias("x"))
            letters = sorted(r["x"] for r in cut.distinct().toLocalIterator())
            count = lambda vocab, least: _frame_counts(words, vocab, max_piece, least)
            top = lambda: tuple(words.agg(F.max("parts"), F.max(F.length("word"))).first())

        def train(least: float) -> Vocabulary:
            vocab = None
            for _ in range(rounds):
                kept = _kept(count(vocab, least * VOTE_PARTS), least * VOTE_PARTS)
                order = sorted(kept, key=lambda x: (-kept[x], x))
                vocab = Vocabulary(tuple(dict.fromkeys([*letters, *order])), specials)
            return vocab

        if threshold is not None:
            return train(threshold)
        most, longest = top()
        low, high = 1.0, most / VOTE_PARTS * longest
        best = train(high)
        for _ in range(12):
            mid = (low * high) ** 0.5
            found = train(mid)
            if len(found) <= (vocab_size or 0):
                best, high = found, mid
            else:
                low = mid
        return best
    finally:
        words.unpersist()


def tokenize(examples: DataFrame, vocab: Vocabulary, max_chars: int = 100) -> DataFrame:
    """example_id and ids; the vocabulary travels as a broadcast, words repeat so each is cut once a batch."""
    shared = examples.sparkSession.sparkContext.broadcast(vocab)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, list[int]] = {}
        for batch in batches:
            out = []
            for words in batch.column("words").to_pylist():
                ids = []
                for w in words or []:
                    if w not in known:
                        if len(known) > 500_000:
                            known.clear()
                        known[w] = shared.value.segment(w, max_chars)
                    ids += known[w]
                out.append(ids)
            yield pa.RecordBatch.from_arrays([batch.column("example_id"), pa.array(out, pa.list_(pa.int32()))], ["example_id", "ids"])

    return examples.select("example_id", "words").mapInArrow(run, "example_id string, ids array<int>")


def pair_scores(hist: DataFrame) -> DataFrame:
    """a, b, pair_votes, score: the first round's merge candidates, one shuffle each for parts and pairs."""
    n = F.length("word")
    parts = F.transform(F.sequence(F.lit(1), n), lambda i: F.when(i > 1, F.concat(F.lit(MARK), F.substring(F.col("word"), i, F.lit(1)))).otherwise(F.substring(F.col("word"), i, F.lit(1))))
    cut = hist.where(n > 0).select("noisy", parts.alias("s"))
    single = cut.select("noisy", F.explode("s").alias("p")).groupBy("p").agg(F.sum("noisy").alias("votes"))
    k = F.size("s") - 1
    pairs = cut.select("noisy", F.inline(F.arrays_zip(F.slice("s", F.lit(1), k).alias("a"), F.slice("s", F.lit(2), k).alias("b")))).groupBy("a", "b").agg(F.sum("noisy").alias("pair_votes"))
    # single pieces are as many as letters: a small table
    left = F.broadcast(single.select(F.col("p").alias("a"), F.col("votes").alias("va")))
    right = F.broadcast(single.select(F.col("p").alias("b"), F.col("votes").alias("vb")))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "pair_votes", (F.col("pair_votes") / (F.col("va") * F.col("vb"))).alias("score"))


def stats(tokens: DataFrame, vocab: Vocabulary) -> DataFrame:
    """One row: words (if present), pieces, unknown pieces."""
    unknown = vocab.index[vocab.specials[1]]
    return tokens.agg(F.sum(F.size("ids")).alias("n_pieces"), F.sum(F.size(F.filter("ids", lambda x: x == unknown))).alias("n_unknown"))


def coverage(votes: DataFrame, released: DataFrame) -> DataFrame:
    """One row: votes and running words (word, votes, n), in all and of released words."""
    both = votes.join(released.select("word", F.lit(True).alias("inside")), "word", "left")
    sums = {f"n_{name}{'_covered' if part else ''}": F.sum(F.when(F.col("inside"), F.col(c)) if part else F.col(c)) for name, c in (("votes", "votes"), ("words", "n")) for part in (False, True)}
    return both.agg(*[v.cast("bigint").alias(k) for k, v in sums.items()])


def vocab_leaks(pieces: DataFrame, secrets: DataFrame, min_chars: int = 6) -> DataFrame:
    """Pieces that equal a secret's word: what a vocabulary would give away."""
    plain = pieces.select("piece", F.regexp_replace("piece", f"^{MARK}", "").alias("word")).where(F.length("word") >= min_chars)
    return plain.join(secrets.select("word").distinct(), "word", "left_semi").select("piece")
