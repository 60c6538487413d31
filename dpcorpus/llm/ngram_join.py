"""N-gram Jaccard join: which texts share enough word n-grams, by a prefix-tree join.

A text's set holds the hashes of its distinct n-word shingles (the whole sequence for
fewer words). Two texts link when ``100 * shared >= percent * union``. The steps:

1. One scan gives each row's set signature and size. Texts with equal sets are one node
   from here on, so exact copies never make pairs. The same scan counts shingle
   fingerprints; counts move as compressed sorted runs.
2. All shingles get one global order, rarest first: unique ones, then those of few
   texts, then the frequent ones by count. Any order gives the same links, so the table of
   frequent ones is cut to a bound before it is broadcast.
3. Texts that link must share a shingle of the necessary prefix of that order. A second scan writes
   these prefixes, and the ordered sets of the texts whose prefix holds a shingle that other texts hold.
   Each shingle's texts are compared with one leader first (a star, not all pairs).
4. Links are verified on whole sets. Candidates are stored as globally ordered
   sets in a prefix tree; the walk shares what candidates have in common, carries the
   overlap so far, and skips a subtree once that overlap and what remains cannot reach
   what the link needs. A leader with many candidates is dealt over several trees.
5. What then still lies in different components and shares a prefix shingle is compared again: shingles
   of the same texts count as one; the texts of a small group are paired under length and positional bounds,
   those of a larger one are dealt into blocks, and each block's tree meets the other blocks, so no pairs
   are written but links.
6. Components of the links.

Hashes are 64 bits wide; among N different sets about N*N/2**65 pairs are expected to
share a signature by chance.

Edge cases: null, empty and blank texts have no set and stay alone, with their own doc_id as
component; a null doc_id never names a component unless all its ids are null; rows may
repeat; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm import graph
from dpcorpus.llm.common import Scratch, only, pieces, row_hashes
from dpcorpus.llm.textkernels import STEP, U64, Key, combine, mix, new_key, pack_counts, pack_sorted, text_blocks, trim, unique_counts, unpack_counts, unpack_sorted, word_hashes

#: Bits of a fingerprint beyond those that number all words, so that few meet by chance.
SPARE_BITS = 10
#: The filter of those seen twice has at most so many bits (32 MB); once it fills up, more shingles than need be are posted, at most a fifth of all.
MOST_SEEN_BITS = 28
#: Bytes of text whose fingerprints one range counts.
RANGE_BYTES = 64 << 20
#: Most frequent shingles that are broadcast with their counts (12 bytes each).
MAX_FREQUENT = 1_000_000
MIN_FREQUENT = 8
#: Candidates of one leader that one prefix tree holds, and bytes of their sets (a larger set is a tree of its own).
TREE_SETS, TREE_BYTES = 128, 32 << 20
#: Texts of a shingle up to which they are paired row by row, and those that one block holds beyond that.
PAIRED, BLOCK = 64, 512


def shingle_sets(column: pa.Array, words: int, key: Key) -> Iterator[tuple[int, np.ndarray]]:
    """(row, ascending distinct shingle hashes) for each row of a string column."""
    for row, _, data, offsets in text_blocks(column):
        hashes, first = word_hashes(data, offsets, key=key)
        grams = combine(hashes, words)
        for i in range(len(offsets) - 1):
            a, b = first[i], first[i + 1]
            if b - a >= words:
                yield row + i, np.unique(grams[a : b - words + 1])
            elif b > a:
                yield row + i, combine(hashes[a:b], int(b - a))
            else:
                yield row + i, hashes[:0]


def signature(grams: np.ndarray) -> int:
    """Signed 64-bit hash of a set; 0 for the empty set."""
    if not len(grams):
        return 0
    total = np.sum(mix(grams * STEP), dtype=U64) + U64(len(grams))
    return int(mix(np.array([total], U64)).view(np.int64)[0]) or 1


def needed_prefix(n: int, percent: int) -> int:
    """Length of the prefix in which two linked sets must share a shingle."""
    return n - -(-percent * n // 100) + 1


@dataclass(frozen=True)
class Plan:
    """What all scans of one call share: shingle length, limit, hash key, and sizes that follow the input's bytes."""

    words: int
    percent: int
    key: Key
    #: Bits of a fingerprint; ranges that counts are dealt over; bits of the filter of those seen twice.
    print_bits: int
    parts: int
    seen_bits: int

    @classmethod
    def of(cls, docs: DataFrame, words: int, percent: int) -> Plan:
        size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        bits = max(16, (size // 4).bit_length())
        return cls(words, percent, new_key(), min(64, bits + SPARE_BITS), max(pieces(docs.sparkSession), -(-size // RANGE_BYTES)), min(MOST_SEEN_BITS, bits + 1))

    def sets(self, column: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
        return shingle_sets(column, self.words, self.key)

    def prints(self, grams: np.ndarray) -> np.ndarray:
        return grams >> U64(64 - self.print_bits)


def _measure(plan: Plan):
    schema = "kind int, doc_id bigint, t1 bigint, sig bigint, n bigint, part int, m bigint, prints binary, counts binary"
    arrow = pa.schema(
        [("kind", pa.int32()), ("doc_id", pa.int64()), ("t1", pa.int64()), ("sig", pa.int64()), ("n", pa.int64()), ("part", pa.int32()), ("m", pa.int64()), ("prints", pa.binary()), ("counts", pa.binary())]
    )
    bounds = np.array([((p << plan.print_bits) + plan.parts - 1) // plan.parts for p in range(plan.parts)], U64)

    def flush(held: list[np.ndarray]) -> pa.RecordBatch:
        values, counts = unique_counts(np.concatenate(held))
        at = np.append(np.searchsorted(values, bounds), len(values))
        rows = [(p, b - a, pack_sorted(values[a:b]), pack_counts(counts[a:b])) for p, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True)) if b > a]
        k = len(rows)
        cols = list(zip(*rows, strict=True)) if rows else [[], [], [], []]
        none = pa.nulls(k, pa.int64())
        return pa.RecordBatch.from_arrays([pa.array([1] * k, pa.int32()), none, none, none, none, pa.array(cols[0], pa.int32()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.binary()), pa.array(cols[3], pa.binary())], schema=arrow)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            sigs, sizes = np.zeros(len(batch), np.int64), np.zeros(len(batch), np.int64)
            for i, grams in plan.sets(batch.column("text")):
                sigs[i], sizes[i] = signature(grams), len(grams)
                held.append(plan.prints(grams))
                size += len(grams)
                if size > 2_000_000:
                    yield flush(held)
                    held, size = [], 0
            k = len(batch)
            yield pa.RecordBatch.from_arrays([pa.array([0] * k, pa.int32()), batch.column("doc_id"), batch.column("t1"), pa.array(sigs), pa.array(sizes), pa.nulls(k, pa.int32()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.binary()), pa.nulls(k, pa.binary())], schema=arrow)
        if held:
            yield flush(held)
        trim()

    return run, schema


def _merge_prints(plan: Plan):
    """Frequent fingerprints of one part, and the part's slice of the seen-twice filter."""

    def run(table: pa.Table) -> pa.Table:
        values, counts = unique_counts(
            np.concatenate([unpack_sorted(x, n) for x, n in zip(table["prints"].to_pylist(), table["m"].to_pylist(), strict=True)]),
            np.concatenate([unpack_counts(x, n) for x, n in zip(table["counts"].to_pylist(), table["m"].to_pylist(), strict=True)]),
        )
        often = counts >= MIN_FREQUENT
        twice = (values[counts >= 2] >> U64(plan.print_bits - plan.seen_bits)).astype(np.int64)
        rows = {"print": values[often].view(np.int64), "count": counts[often], "byte": np.full(int(often.sum()), -1), "bits": [None] * int(often.sum())}
        if len(twice):
            low, high = twice[0] >> 3, twice[-1] >> 3
            flags = np.zeros((high - low + 1) * 8, bool)
            flags[twice - (low << 3)] = True
            rows = {"print": np.append(rows["print"], 0), "count": np.append(rows["count"], 0), "byte": np.append(rows["byte"], low), "bits": [*rows["bits"], np.packbits(flags, bitorder="little").tobytes()]}
        return pa.table({"print": pa.array(rows["print"], pa.int64()), "count": pa.array(rows["count"], pa.int64()), "byte": pa.array(rows["byte"], pa.int64()), "bits": pa.array(rows["bits"], pa.binary())})

    return run


class Rarity:
    """The global order: what is broadcast of the counts. Its size is bounded."""

    def __init__(self, plan: Plan, frequent: np.ndarray, counts: np.ndarray, seen: np.ndarray):
        self.plan, self.frequent, self.counts, self.seen = plan, frequent, counts, seen

    def levels(self, grams: np.ndarray) -> np.ndarray:
        """0: in one text only, 1: in few, else the count."""
        prints = self.plan.prints(grams)
        at = (prints >> U64(self.plan.print_bits - self.plan.seen_bits)).astype(np.int64)
        out = ((self.seen[at >> 3] >> (at & 7).astype(np.uint8)) & 1).astype(np.int64)
        if len(self.frequent) and (some := np.flatnonzero(out)).size:
            k = np.minimum(np.searchsorted(self.frequent, prints[some]), len(self.frequent) - 1)
            same = self.frequent[k] == prints[some]
            out[some[same]] = self.counts[k[same]]
        return out


def rarity(prints: DataFrame, plan: Plan, work: Scratch) -> Rarity:
    merged = prints.repartition(plan.parts, "part").groupBy("part").applyInArrow(_merge_prints(plan), "print bigint, count bigint, byte bigint, bits binary")
    merged = work.save(merged, "rarity")
    often = merged.where("byte < 0")
    steps = [MIN_FREQUENT << i for i in range(40)]
    held = often.agg(*[F.count_if(F.col("count") >= s).alias(f"s{s}") for s in steps]).first()
    least = next(s for s in steps if held[f"s{s}"] <= MAX_FREQUENT)
    top = often.where(F.col("count") >= least).select("print", "count").toArrow()
    values = top["print"].to_numpy().astype(U64)
    order = np.argsort(values)
    seen = np.zeros((1 << (plan.seen_bits - 3)) + 8, np.uint8)
    for row in merged.where("byte >= 0").select("byte", "bits").toLocalIterator():
        x = np.frombuffer(row["bits"], np.uint8)
        seen[row["byte"] : row["byte"] + len(x)] |= x
    work.drop("rarity")
    return Rarity(plan, values[order], top["count"].to_numpy()[order].astype(np.int64), seen)


#: Signatures that a task remembers, so that copies in it are not sent again.
REMEMBERED = 50_000


def _postings(shared):
    """kind 0: (token, sig, n, pos) of the prefixes; kind 1: (sig, n, grams), frequent first, of the texts that have such a row."""
    schema = "kind int, token bigint, sig bigint, n bigint, pos bigint, grams binary"

    def batch_of(kind: int, columns: dict[str, pa.Array]) -> pa.RecordBatch:
        m = len(columns["sig"])
        none = {"token": pa.int64(), "pos": pa.int64(), "grams": pa.binary()}
        columns = {"kind": pa.array(np.full(m, kind, np.int32)), **columns}
        names = ["kind", "token", "sig", "n", "pos", "grams"]
        return pa.RecordBatch.from_arrays([columns[c] if c in columns else pa.nulls(m, none[c]) for c in names], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, done = shared.value, set()

        def flush(out: list[tuple]) -> Iterator[pa.RecordBatch]:
            tokens, sigs, sizes, pos, sets = zip(*out, strict=True)
            m = [len(x) for x in tokens]
            yield batch_of(0, {"token": pa.array(np.concatenate(tokens)), "sig": pa.array(np.repeat(sigs, m)), "n": pa.array(np.repeat(sizes, m)), "pos": pa.array(np.concatenate(pos))})
            yield batch_of(1, {"sig": pa.array(sigs, pa.int64()), "n": pa.array(sizes, pa.int64()), "grams": pa.array(sets, pa.binary())})

        for batch in batches:
            out, size = [], 0
            for _, grams in order.plan.sets(batch.column("text")):
                sig = signature(grams)
                if not sig or sig in done:
                    continue
                if len(done) < REMEMBERED:
                    done.add(sig)
                levels = order.levels(grams)
                rarest = np.argsort(levels, kind="stable")
                prefix = rarest[: needed_prefix(len(grams), order.plan.percent)]
                pos = np.flatnonzero(levels[prefix])
                if len(pos):
                    out.append((grams[prefix[pos]].view(np.int64), sig, len(grams), pos, grams[rarest[::-1]].tobytes()))
                    size += len(out[-1][4])
                if size > 4 << 20:
                    yield from flush(out)
                    out, size = [], 0
            if out:
                yield from flush(out)
        trim()

    return run, schema


class PrefixTree:
    """Globally ordered sets, kept in the order of a depth-first walk of their trie.

    Neighbours share the path down to their common prefix; ``shared`` holds its length.
    """

    def __init__(self, sets: list[np.ndarray]):
        self.order = sorted(range(len(sets)), key=lambda i: sets[i].astype(">u8").tobytes())
        self.sets = [sets[i] for i in self.order]
        self.shared = [0] * len(sets)
        for i in range(1, len(sets)):
            a, b = self.sets[i - 1], self.sets[i]
            m = min(len(a), len(b))
            differ = np.flatnonzero(a[:m] != b[:m])
            self.shared[i] = int(differ[0]) if differ.size else m
        self.longest = max((len(x) for x in sets), default=0)

    def linked(self, probe: np.ndarray, percent: int, skip=lambda i: False, step: int = 64) -> Iterator[int]:
        """Indexes of the sets that link with ``probe``, walking the trie once; those that ``skip`` names are passed over."""
        keys, p = np.sort(probe), len(probe)
        path, depth, cut = np.zeros(self.longest + 1, np.int64), 0, None
        for i, grams in enumerate(self.sets):
            n = len(grams)
            depth = min(depth, self.shared[i])
            if cut is not None and self.shared[i] >= cut[0] and n <= cut[1]:
                continue  # in a subtree that cannot reach what sets this long need
            cut = None
            if skip(self.order[i]):
                continue
            need = -(-percent * (p + n) // (100 + percent))
            while depth < n:
                if path[depth] + n - depth < need:
                    cut = (depth, n)
                    break
                end = min(n, depth + step)
                part = grams[depth:end]
                k = np.minimum(np.searchsorted(keys, part), p - 1)
                path[depth + 1 : end + 1] = path[depth] + np.cumsum(keys[k] == part)
                depth = end
            if depth == n and path[n] >= need:
                yield self.order[i]


class Joined:
    """Which components the links found so far have joined."""

    def __init__(self):
        self.up: dict[int, int] = {}

    def of(self, x: int) -> int:
        while (y := self.up.get(x, x)) != x:
            self.up[x] = x = self.up.get(y, y)
        return x

    def join(self, x: int, y: int) -> None:
        self.up[self.of(x)] = self.of(y)


class Block:
    """The sets of one task's tree, and what walks it.

    Only sets of different components are compared, whose sizes and places (``reach``: what
    the set holds from the shared shingle on) allow a link; a link that joins two counts for the rest
    of the task, so a task gives fewer links than it has components.
    """

    def __init__(self, percent: int):
        self.percent, self.held, self.about, self.tree, self.joined = percent, [], None, None, Joined()

    def hold(self, sig: int, root: int, reach: int, grams: np.ndarray) -> None:
        self.held.append((sig, root, reach, grams))
        self.about = self.tree = None

    def walk(self, sig: int, root: int, reach: int, grams: np.ndarray, after: int = -1) -> Iterator[tuple[int, int]]:
        """Links of a set with those held, or with those held after the given one."""
        if self.about is None:
            self.about = np.array([x[1] for x in self.held], np.int64), np.array([len(x[3]) for x in self.held]), np.array([x[2] for x in self.held])
        n, (roots, sizes, reaches) = len(grams), self.about
        can = (roots != root) & (100 * np.minimum(sizes, n) >= self.percent * np.maximum(sizes, n)) & ((100 + self.percent) * np.minimum(reaches, reach) >= self.percent * (sizes + n))
        can[: after + 1] = False
        if not can.any():
            return
        self.tree = self.tree or PrefixTree([x[3] for x in self.held])
        for i in self.tree.linked(grams, self.percent, lambda i: not can[i] or self.joined.of(self.held[i][1]) == self.joined.of(root)):
            self.joined.join(self.held[i][1], root)
            yield sig, self.held[i][0]

    def among(self) -> Iterator[tuple[int, int]]:
        """Links of the sets held with each other."""
        for i, x in enumerate(self.held):
            yield from self.walk(*x, after=i)


def _verify(percent: int):
    """Streams rows sorted by (task, kind): the sets of a tree (kind 0), then those that walk it (kind 1), or sets that do both (kind 2).

    Gives links (a, b). A ``reach`` of null is the whole set.
    """

    def batch_of(found: list[tuple[int, int]]) -> pa.RecordBatch:
        a, b = zip(*found, strict=True) if found else ((), ())
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, block, both, found = None, Block(percent), False, []
        for batch in batches:
            for now, kind, sig, root, reach, grams in zip(*[batch.column(c).to_pylist() for c in ("task", "kind", "sig", "root", "reach", "grams")], strict=True):
                if now != task:
                    found += block.among() if both else ()
                    task, block, both = now, Block(percent), False
                row = sig, root, len(grams) // 8 if reach is None else reach, np.frombuffer(grams, U64)
                if kind != 1:
                    block.hold(*row)
                    both = both or kind == 2
                elif block.held:
                    found += block.walk(*row)
            yield batch_of(found)
            found = []
        yield batch_of(list(block.among()) if both else [])
        trim()

    return run


def _pack_bits(table: pa.Table) -> pa.Table:
    """One row (byte, bits) for a group of places in a filter."""
    at = table["at"].to_numpy()
    low, high = int(at.min()) >> 3, int(at.max()) >> 3
    flags = np.zeros((high - low + 1) * 8, bool)
    flags[at - (low << 3)] = True
    return pa.table({"byte": pa.array([low], pa.int64()), "bits": pa.array([np.packbits(flags, bitorder="little").tobytes()], pa.binary())})


def sifted(sets: DataFrame, wanted: DataFrame) -> tuple[DataFrame, Broadcast]:
    """The rows of ``sets`` with a wanted signature, and few others by chance; and the broadcast, to destroy after use.

    The filter has 16 bits or more for each signature as far as its bound allows, so sets that nothing needs are not shuffled.
    """
    bits = min(MOST_SEEN_BITS, max(10, (16 * wanted.count()).bit_length()))
    places = wanted.select(F.shiftrightunsigned("sig", 64 - bits).alias("at")).withColumn("part", F.col("at").bitwiseAND(-1 << 20))
    seen = np.zeros(1 << (bits - 3), np.uint8)
    found = places.groupBy("part").applyInArrow(_pack_bits, "byte bigint, bits binary").toArrow()
    for low, x in zip(found["byte"].to_pylist(), found["bits"].to_pylist(), strict=True):
        seen[low : low + len(x)] |= np.frombuffer(x, np.uint8)
    shared = sets.sparkSession.sparkContext.broadcast(seen)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flags = shared.value
        for batch in batches:
            at = (batch.column("sig").to_numpy().view(U64) >> U64(64 - bits)).astype(np.int64)
            yield batch.filter(pa.array((flags[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1))

    return sets.mapInArrow(run, sets.schema), shared


def _links_of(rows: DataFrame, sets: DataFrame, percent: int, work: Scratch, name: str) -> DataFrame:
    """Links among (task, kind, sig, root, reach): within a task, each text of kind 1 with those of kind 0, and those of kind 2 with each other."""
    needed = work.save(rows.select("sig").distinct(), f"{name}-needed")
    some, shared = sifted(sets, needed)
    # a task sends a set once, but several tasks may send the same
    rows = rows.join(some.dropDuplicates(["sig"]), "sig")
    rows = rows.repartition(pieces(rows.sparkSession), "task").sortWithinPartitions("task", "kind")
    links = work.save(rows.select("task", "kind", "sig", "root", "reach", "grams").mapInArrow(_verify(percent), "a bigint, b bigint"), f"{name}-links")
    shared.destroy()
    return links


def _of_leaders(pairs: DataFrame) -> DataFrame:
    """(task, kind, sig, root, reach) for pairs (a, b, n): a leader a walks the trees of its candidates b, of n shingles each."""
    salts = pairs.groupBy("a").agg(F.greatest(F.ceil(F.count("*") / TREE_SETS), F.ceil(F.sum("n") * 8 / TREE_BYTES)).alias("salts"))
    dealt = pairs.join(salts, "a").select("a", F.pmod("b", "salts").alias("salt"), F.col("b").alias("sig"))
    task = F.xxhash64("a", "salt").alias("task")
    rows = dealt.select(task, F.lit(0).alias("kind"), "sig").unionAll(dealt.select(task, F.lit(1).alias("kind"), F.col("a").alias("sig")).distinct())
    return rows.select("*", F.col("sig").alias("root"), F.lit(None).cast("bigint").alias("reach"))


def _of_blocks(groups: DataFrame) -> DataFrame:
    """(task, kind, sig, root, reach) for the texts of large groups: each two blocks meet in one task, a block with itself too."""
    of = groups.withColumn("x", F.pmod(F.xxhash64("sig", "g"), F.col("blocks")))
    of = of.select("g", "sig", "root", (F.col("n") - F.col("pos")).alias("reach"), "x", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)).alias("y"))
    low, high = F.least("x", "y"), F.greatest("x", "y")
    kind = F.when(F.col("x") == F.col("y"), F.lit(2)).otherwise((F.col("x") > F.col("y")).cast("int")).alias("kind")
    return of.select(F.xxhash64("g", low, high).alias("task"), kind, "sig", "root", "reach")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """One row for each document: doc_id, n_shingles, component_id, t1, root.

    component_id is the least doc_id that links lead to, the own one included; t1 is the hash of
    the row's doc_id and text; root names the component (null for a text without a set).
    """
    spark = docs.sparkSession
    work = Scratch(spark, "ngram-join")
    docs = only(docs, doc_id="bigint", text="string")
    docs = docs.withColumn("t1", row_hashes(F.col("doc_id"), F.col("text"))["t1"])
    plan = Plan.of(docs, words, percent)
    run, schema = _measure(plan)
    scanned = work.save(docs.mapInArrow(run, schema), "scanned", ["kind"])
    members = scanned.where("kind = 0").select("doc_id", "t1", "sig", "n")
    shared = spark.sparkContext.broadcast(rarity(scanned.where("kind = 1").select("part", "m", "prints", "counts"), plan, work))

    run, schema = _postings(shared)
    second = work.save(docs.select("text").mapInArrow(run, schema), "second", ["kind"])
    shared.destroy()
    postings = work.save(second.where("kind = 0").select("token", "sig", "n", "pos").distinct(), "postings")
    sets = second.where("kind = 1").select("sig", "grams")
    leaders = postings.groupBy("token").agg(F.min(F.struct("pos", "sig", "n")).alias("lead"), F.count("*").alias("k")).where("k > 1")
    met = postings.join(leaders, "token")
    similar = lambda x, y: 100 * F.least(x, y) >= percent * F.greatest(x, y)
    stars = met.where((F.col("sig") != F.col("lead.sig")) & similar(F.col("n"), F.col("lead.n")))
    stars = work.save(stars.select(F.col("lead.sig").alias("a"), F.col("sig").alias("b"), "n").distinct(), "stars")
    links = _links_of(_of_leaders(stars), sets, percent, work, "star")
    roots = work.save(graph.components(links, work, "first"), "first-roots")

    # texts that a shingle still joins across components; shingles of the same texts are one group
    placed = postings.join(roots.withColumnRenamed("node", "sig"), "sig", "left").withColumn("root", F.coalesce("root", "sig"))
    lists = placed.groupBy("token").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.bit_xor(F.xxhash64("sig")).alias("x"), F.bit_xor(F.xxhash64(F.lit("list"), "sig")).alias("y"), F.count("*").alias("k"), F.sum("n").alias("size"))
    blocks = F.greatest(F.ceil(F.col("k") / BLOCK), F.ceil(F.col("size") * 8 / TREE_BYTES)).alias("blocks")
    lists = lists.where("low < high").select("token", F.xxhash64("x", "y", "k").alias("g"), "k", blocks)
    groups = placed.join(lists, "token").groupBy("g", "sig").agg(F.min("pos").alias("pos"), *[F.first(c).alias(c) for c in ("n", "root", "k", "blocks")])
    groups = work.save(groups, "groups")
    x, y = groups.where(F.col("k") <= PAIRED).alias("x"), groups.where(F.col("k") <= PAIRED).alias("y")
    reach = F.least(F.col("x.n") - F.col("x.pos"), F.col("y.n") - F.col("y.pos"))
    rest = x.join(y, F.col("x.g") == F.col("y.g")).where(
        (F.col("x.sig") < F.col("y.sig"))
        & (F.col("x.root") != F.col("y.root"))
        & similar(F.col("x.n"), F.col("y.n"))
        & ((100 + percent) * reach >= percent * (F.col("x.n") + F.col("y.n")))
    )
    rest = rest.select(F.col("x.sig").alias("a"), F.col("y.sig").alias("b"), F.col("y.n").alias("n")).distinct()
    tried = stars.select("a", "b").unionAll(stars.select(F.col("b").alias("a"), F.col("a").alias("b")))
    tasks = _of_leaders(work.save(rest.join(tried, ["a", "b"], "left_anti"), "rest")).unionAll(_of_blocks(groups.where(F.col("k") > PAIRED)))
    tasks = work.save(tasks, "tasks")
    more = _links_of(tasks, sets, percent, work, "rest")
    edges = roots.select(F.col("node").alias("a"), F.col("root").alias("b")).unionAll(more)
    roots = graph.components(edges, work, "last")

    # copies are folded by signature first; each signature's label is then a row of a plain table
    folded = members.where("sig <> 0").groupBy("sig").agg(F.min("doc_id").alias("least"))
    folded = folded.join(roots.withColumnRenamed("node", "sig"), "sig", "left").withColumn("root", F.coalesce("root", "sig"))
    folded = work.save(folded, "folded")
    least = folded.groupBy("root").agg(F.min("least").alias("component_id"))
    labels = work.save(folded.select("sig", "root").join(least, "root"), "labels")
    out = members.join(labels, "sig", "left")
    out = out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("sig") == 0, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), "t1", "root")
    out = work.save(out, "result")
    work.keep("result")
    return out


def one_of_each(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """The input's rows, but of each component only one: of the least doc_id, then the least hash.

    Texts without a set are no component and all stay; rows equal in doc_id and text count once.
    """
    found = near_duplicates(docs, words, percent)
    first = F.struct(F.col("doc_id").isNull(), "doc_id", "t1")
    keep = found.where("root IS NOT NULL").groupBy("root").agg(F.min(first).alias("one")).select("one.t1")
    keep = keep.unionAll(found.where("root IS NULL").select("t1").distinct())
    key = row_hashes(F.col("doc_id").cast("bigint"), F.col("text").cast("string"))["t1"]
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), key.alias("t1"))
    return keyed.join(keep, "t1", "left_semi").dropDuplicates(["t1"]).select("row.*")
