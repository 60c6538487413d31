"""Best-fit packing by a grouping genetic algorithm on islands.

Documents are encoded and cut into pieces of at most ``capacity`` ids; a full piece is a
sequence by itself. The rest are dealt into blocks of bounded size, each a packing
problem of its own. On each block several islands evolve packings: crossover injects
whole well-filled bins of one parent into another, removes the bins that hold the same
pieces, and puts the displaced pieces back by best fit, longest first. Islands run as rows of a
DataFrame, so they spread over executors; between rounds each one's elite migrates to
the next island of the block. A block stops at once when a packing meets the lower
bound on the number of bins.

All that moves are piece rows and piece lengths, never ids. Blocks are dealt by a
piece number that is written down first, so equal rows spread evenly.

Edge cases: null and empty texts are the end id alone; a piece of exactly ``capacity`` is
full; equal rows are packed each; an empty table gives an empty result; other columns are
ignored.
"""

from __future__ import annotations

import random
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm.common import Scratch, only, pieces
from dpcorpus.llm.textkernels import trim
from dpcorpus.llm.tokens import encoded_blocks

PIECES = "uid bigint, doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint"


def cuts(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: only the first may be shorter."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity or capacity
    return [(0, first), *[(a, capacity) for a in range(first, n, capacity)]]


def _cut(tokenizer: str, end_id: int | None, capacity: int):
    end = np.array([] if end_id is None else [end_id], np.uint32)
    schema = pa.schema([("uid", pa.int64()), ("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        uid = TaskContext.get().partitionId() << 40
        for batch in batches:
            doc_ids = batch.column("doc_id")
            for a, ids, sizes in encoded_blocks(tokenizer, batch.column("text")):
                rows = []
                to = np.cumsum(sizes)
                for i, (x, y) in enumerate(zip((to - sizes).tolist(), to.tolist(), strict=True)):
                    whole = np.concatenate([ids[x:y], end]).astype("<u4", copy=False)
                    for k, (s, n) in enumerate(cuts(len(whole), capacity)):
                        rows.append((uid, doc_ids[a + i].as_py(), k, s, n, zlib.crc32(whole[s : s + n])))
                        uid += 1
                # a block at a time: what waits here is bounded by its bytes, not by rows
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
        trim()

    return run


def cut_pieces(docs: DataFrame, tokenizer: str, end_id: int | None = 0, capacity: int = 2048) -> DataFrame:
    return only(docs, doc_id="bigint", text="string").mapInArrow(_cut(tokenizer, end_id, capacity), PIECES)


def lower_bound(sizes: np.ndarray, capacity: int) -> int:
    """Bins that any packing needs: by the sum, and by pieces too long to share a bin."""
    best = -(-int(sizes.sum()) // capacity)
    for k in np.unique(sizes[sizes <= capacity // 2]):
        big, mid = sizes[sizes > capacity - k], sizes[(sizes > capacity // 2) & (sizes <= capacity - k)]
        small = sizes[(sizes >= k) & (sizes <= capacity // 2)]
        free = len(mid) * capacity - int(mid.sum())
        best = max(best, len(big) + len(mid) + max(0, -(-(int(small.sum()) - free) // capacity)))
    return max(best, int((sizes > capacity // 2).sum()))


class Packing:
    """A set of bins, each a list of piece numbers; ``room`` is what each has left."""

    def __init__(self, sizes: list[int], capacity: int):
        self.sizes, self.capacity = sizes, capacity
        self.bins: list[list[int]] = []
        self.room: list[int] = []

    def fit(self, items: list[int]) -> Packing:
        """Best fit, longest first: a bit set of the rooms present finds the tightest in one step."""
        by_room: dict[int, list[int]] = {}
        mask = 0
        for b, r in enumerate(self.room):
            if r:
                by_room.setdefault(r, []).append(b)
                mask |= 1 << r
        for i in sorted(items, key=self.sizes.__getitem__, reverse=True):
            size = self.sizes[i]
            fits = mask >> size
            if fits:
                room = size + (fits & -fits).bit_length() - 1
                b = by_room[room].pop()
                if not by_room[room]:
                    mask ^= 1 << room
                self.bins[b].append(i)
            else:
                b, room = len(self.bins), self.capacity
                self.bins.append([i])
                self.room.append(0)
            left = self.room[b] = room - size
            if left:
                by_room.setdefault(left, []).append(b)
                mask |= 1 << left
        return self

    def fitness(self) -> tuple[int, float]:
        """Fewer bins first, then the mean square of their fill."""
        c = self.capacity
        return -len(self.bins), sum((1 - r / c) ** 2 for r in self.room) / max(1, len(self.bins))

    def labels(self) -> np.ndarray:
        out = np.zeros(len(self.sizes), np.int32)
        for b, items in enumerate(self.bins):
            out[items] = b
        return out

    @classmethod
    def of(cls, sizes: list[int], capacity: int, labels: np.ndarray) -> Packing:
        out = cls(sizes, capacity)
        n = int(labels.max()) + 1 if len(labels) else 0
        out.bins, out.room = [[] for _ in range(n)], [capacity] * n
        for i, b in enumerate(labels.tolist()):
            out.bins[b].append(i)
            out.room[b] -= sizes[i]
        return out


def crossover(a: Packing, b: Packing, rng: random.Random, share: float = 0.3) -> Packing:
    """Child of ``a`` with well-filled bins of ``b`` injected."""
    ranked = sorted(range(len(b.bins)), key=lambda k: b.room[k] + rng.random() * 0.02 * b.capacity)
    take = ranked[: max(1, int(len(ranked) * share * (0.5 + rng.random())))]
    child = Packing(a.sizes, a.capacity)
    inside = set()
    for k in take:
        child.bins.append(list(b.bins[k]))
        child.room.append(b.room[k])
        inside.update(b.bins[k])
    displaced = []
    for k, items in enumerate(a.bins):
        if inside.isdisjoint(items):
            child.bins.append(list(items))
            child.room.append(a.room[k])
        else:
            displaced += [i for i in items if i not in inside]
    return child.fit(displaced)


def mutate(a: Packing, rng: random.Random, share: float = 0.05) -> Packing:
    """Empties the worst-filled bins and a few others, and packs their pieces anew."""
    order = sorted(range(len(a.bins)), key=lambda k: -a.room[k])
    n = max(2, int(len(order) * share))
    gone = set(order[:n]) | set(rng.sample(order, min(n, len(order))))
    child = Packing(a.sizes, a.capacity)
    for k, items in enumerate(a.bins):
        if k not in gone:
            child.bins.append(list(items))
            child.room.append(a.room[k])
    free = [i for k in sorted(gone) for i in a.bins[k]]
    rng.shuffle(free)
    return child.fit(free)


def evolve(sizes: np.ndarray, capacity: int, elites: list[np.ndarray], seed: int, population: int = 4, generations: int = 5) -> np.ndarray:
    """Labels of the best packing that one island finds, starting from migrated elites."""
    rng, held = random.Random(seed), sizes.tolist()
    first = [Packing.of(held, capacity, x) for x in elites] or [Packing(held, capacity).fit(list(range(len(held))))]
    target = lower_bound(sizes, capacity)
    pool = sorted(first, key=Packing.fitness, reverse=True)
    if len(pool[0].bins) <= target:
        return pool[0].labels()
    while len(pool) < population:
        pool.append(mutate(rng.choice(first), rng, 0.2))
    for _ in range(generations):
        pool.sort(key=Packing.fitness, reverse=True)
        a, b = pool[0], rng.choice(pool[1:])
        pool += [crossover(a, b, rng), crossover(b, a, rng), mutate(a, rng)]
        pool = sorted(pool, key=Packing.fitness, reverse=True)[:population]
        if len(pool[0].bins) <= target:
            break
    return pool[0].labels()


def _islands(capacity: int, round_no: int, population: int, generations: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for block, island, sizes, elites in zip(*[batch.column(c).to_pylist() for c in ("block", "island", "sizes", "elites")], strict=True):
                labels = [np.frombuffer(x, np.int32) for x in elites or []]
                best = evolve(np.frombuffer(sizes, np.int32), capacity, labels, hash((block, island, round_no)), population, generations)
                p = Packing.of(np.frombuffer(sizes, np.int32).tolist(), capacity, best)
                out.append((block, island, p.fitness()[0], p.fitness()[1], best.tobytes()))
            if out:
                types = (pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], ["block", "island", "bins", "fill", "labels"])

    return run


def _block(table: pa.Table) -> pa.Table:
    return pa.table({"block": table["block"][:1], "uids": pa.array([table["uid"].to_numpy().astype(np.int64).tobytes()]), "sizes": pa.array([table["length"].to_numpy().astype(np.int32).tobytes()])})


def _places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Piece number, bin and place in the bin from a block's winning labels."""
    for batch in batches:
        for block, uids, sizes, labels in zip(*[batch.column(c).to_pylist() for c in ("block", "uids", "sizes", "labels")], strict=True):
            bins, lengths = np.frombuffer(labels, np.int32), np.frombuffer(sizes, np.int32).astype(np.int64)
            order = np.argsort(bins, kind="stable")
            ends = np.cumsum(lengths[order])
            before = ends - lengths[order]
            heads = np.flatnonzero(np.concatenate(([True], np.diff(bins[order]) != 0))) if len(order) else np.zeros(0, int)
            base = np.repeat(before[heads], np.diff(np.append(heads, len(order))))
            yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(uids, np.int64)[order]), pa.array((block << 24) + bins[order].astype(np.int64)), pa.array(before - base)], ["uid", "sequence_id", "offset"])


def pack(items: DataFrame, capacity: int = 2048, block_pieces: int = 4096, islands: int = 2, rounds: int = 2, population: int = 4, generations: int = 5, work: Scratch | None = None) -> DataFrame:
    """uid, sequence_id, offset for each (uid, length); lengths are from 1 to ``capacity``. Reads from tables in ``work``."""
    work = work or Scratch(items.sparkSession, "packing")
    spark = items.sparkSession
    rest = items.where(F.col("length") < capacity)
    n_blocks = max(1, -(-rest.count() // block_pieces))
    dealt = rest.select(F.pmod(F.xxhash64("uid"), F.lit(n_blocks)).alias("block"), "uid", "length")
    blocks = work.save(dealt.groupBy("block").applyInArrow(_block, "block bigint, uids binary, sizes binary"), "blocks")
    n_tasks = min(pieces(spark), n_blocks * islands)
    state = blocks.select("block", "sizes", F.explode(F.sequence(F.lit(0), F.lit(islands - 1))).alias("island"), F.lit(None).cast("array<binary>").alias("elites"))
    found = None
    for r in range(rounds):
        run = _islands(capacity, r, population, generations)
        evolved = state.repartition(n_tasks, "block", "island").mapInArrow(run, "block bigint, island int, bins bigint, fill double, labels binary")
        found = work.save(evolved, f"round-{r}")
        own = found.select("block", "island", "labels")
        moved = found.select("block", F.pmod(F.col("island") + 1, F.lit(islands)).cast("int").alias("island"), "labels")
        elites = own.unionAll(moved).groupBy("block", "island").agg(F.collect_list("labels").alias("elites"))
        state = blocks.select("block", "sizes").join(elites, "block").select("block", "sizes", "island", "elites")
    best = found.groupBy("block").agg(F.max_by("labels", F.struct("bins", "fill", "island")).alias("labels"))
    placed = blocks.join(best, "block").mapInArrow(_places, "uid bigint, sequence_id bigint, offset bigint")
    full = items.where(F.col("length") >= capacity).select("uid", (-F.col("uid") - 1).alias("sequence_id"), F.lit(0).cast("bigint").alias("offset"))
    return placed.unionAll(full)


def pack_documents(docs: DataFrame, tokenizer: str, end_id: int | None = 0, capacity: int = 2048) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    work = Scratch(docs.sparkSession, "packing")
    cut = work.save(cut_pieces(docs, tokenizer, end_id, capacity), "pieces")
    out = work.save(cut.join(pack(cut.select("uid", "length"), capacity, work=work), "uid").drop("uid"), "result")
    work.keep("result")
    return out
