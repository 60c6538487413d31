"""Removal of repeated byte strings by longest-previous-factor arrays.

A byte goes if it lies in a string of ``length`` bytes that also starts elsewhere: at an
earlier place only (``keep_first``) or at any other place. The steps:

1. Each window of ``length`` bytes names an anchor: the least-hashed gram inside it, the
   last of equals. Equal windows name equal anchors at equal offsets, so repeats meet by the
   anchor's hash. A window's starts with one anchor are a run; the run's text from the first
   start to the last window's end is the anchor's context. One scan emits each anchor with two
   hashes: of the gram, widened to what all windows of the run share, and of the context.
2. Equal contexts are counted, not gathered: all their windows repeat. An anchor with
   one context is done. Only one copy of each different context whose anchor has several is read.
3. Contexts of an anchor are put in suffix order by prefix doubling to ``length`` bytes.
   Neighbours' common prefixes and each entry's previous and next smaller position in text
   order give the longest previous factor, and, by text order reversed, the longest next one.
   Where either reaches ``length`` the window repeats. An anchor with very many contexts is dealt
   over chunks; window hashes then settle what repeats only across chunks.
4. Runs of repeated windows become spans of bytes, joined to their texts in one shuffle.

Edge cases: null and empty texts have no bytes; texts shorter than ``length`` stay; rows that
repeat in doc_id and text are each other's copies; an empty table gives an empty result; spans may
cut a multi-byte character: the kept bytes are exact, ``kept_text`` replaces what is broken; columns
beyond doc_id and text are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dpcorpus.llm.common import Scratch, only, pieces, row_hashes
from dpcorpus.llm.textkernels import Key, U64, blocks, buffers, lanes, mix, new_key, pack_sorted, trim, unpack_sorted

#: Bytes in an anchor's gram.
GRAM = 128
#: Bytes of a long text that are scanned at once; a multiple of no importance.
STRIDE = 1 << 17
INDEX_BITS = 21
#: Window hashes that one range holds at most, in the mean, when chunks are compared.
PART_WINDOWS = 4_000_000
#: Contexts of one anchor that meet in one suffix order.
CHUNK_CONTEXTS = 2048


class Doubled:
    """Hashes of the strings of 8, 16, 32 ... bytes from each place on, each mixed from two of half its length.

    A string of any length is named by the two longest ones that cover it and by its length. The mix is no
    polynomial and is keyed, so texts cannot be written that collide by their structure.
    """

    def __init__(self, data: np.ndarray, longest: int, key: Key):
        self.odd = U64(key[0] | 1), U64(key[1] | 1)
        self.levels = [self._join(lanes(data)[: max(0, len(data) - 7)] ^ U64(key[0]), U64(key[1]))]
        while 16 << len(self.levels) - 1 <= longest:
            half, d = self.levels[-1], 8 << len(self.levels) - 1
            self.levels.append(self._join(half[: max(0, len(half) - d)], half[d:]))

    def _join(self, a: np.ndarray, b: np.ndarray | U64) -> np.ndarray:
        """Multiplied apart and folded between, so that neither half's difference can cancel the other's by its form."""
        x = a * self.odd[0]
        x ^= x >> U64(32)
        x += b * self.odd[1]
        x ^= x >> U64(29)
        return x

    def of(self, a: np.ndarray, sizes: np.ndarray | int) -> np.ndarray:
        """Hashes of the strings that start at ``a``; sizes are 8 at least."""
        sizes = np.broadcast_to(np.asarray(sizes, np.int64), a.shape)
        out, level = np.zeros(len(a), U64), np.log2(np.maximum(sizes, 1)).astype(np.int64) - 3
        for k in np.unique(level).tolist():
            some = np.flatnonzero(level == k) if level.min(initial=k) != level.max(initial=k) else slice(None)
            at, n = a[some], sizes[some]
            out[some] = mix(self._join(self.levels[k][at], self.levels[k][at + n - (8 << k)] ^ n.astype(U64)))
        return out


def anchors(data: np.ndarray, ends: np.ndarray, length: int, key: Key, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(first start, last start, anchor hash, context hash) for each run of windows.

    ``data`` holds whole texts one after the other, ``ends`` the end of each.
    """
    n, width = len(data), length - gram + 1
    if n < length:
        return (np.zeros(0, np.int64),) * 2 + (np.zeros(0, np.int64),) * 2
    hashed = Doubled(data, length + width, key)
    at = np.arange(n - gram + 1)
    keys = hashed.of(at, gram)
    keys = (keys >> U64(INDEX_BITS) << U64(INDEX_BITS)) | (U64((1 << INDEX_BITS) - 1) - at.astype(U64))
    least, reach = keys, 1
    while reach * 2 <= width:
        least = np.minimum(least[:-reach], least[reach:])
        reach *= 2
    if reach < width:
        least = np.minimum(least[: len(least) - (width - reach)], least[width - reach :])
    starts = np.arange(len(least))
    end_of = np.repeat(ends, np.diff(ends, prepend=0))
    ok = starts + length <= end_of[: len(starts)]
    starts = starts[ok]
    if not len(starts):
        return (np.zeros(0, np.int64),) * 2 + (np.zeros(0, np.int64),) * 2
    place = (U64((1 << INDEX_BITS) - 1) - (least[ok] & U64((1 << INDEX_BITS) - 1))).astype(np.int64)
    new = np.concatenate(([True], (place[1:] != place[:-1]) | (end_of[starts[1:]] != end_of[starts[:-1]])))
    first = np.flatnonzero(new)
    low, high, p = starts[first], starts[np.append(first[1:], len(starts)) - 1], place[first]
    # starts on either side of the middle share more than the gram: two runs with wider anchors
    reach = (length - gram) // 2
    cut = p - reach
    left, right = low < cut, high >= cut
    parts = []
    for some, a, b, x, y in (
        (left, low, np.minimum(high, cut - 1), p - reach, p + gram),
        (right, np.maximum(low, cut), high, p, p + length - reach),
    ):
        a, b, x, y = a[some], b[some], x[some], y[some]
        parts.append((a, b, hashed.of(x, y - x), hashed.of(a, b - a + length)))
    return tuple(np.concatenate(x).view(np.int64) if x[0].dtype == U64 else np.concatenate(x) for x in zip(*parts, strict=True))


def scan_windows(data: np.ndarray, offsets: np.ndarray, length: int, key: Key) -> Iterator[tuple[np.ndarray, ...]]:
    """(row, first start in the row, last start, anchor, context) for all rows, block by block."""
    for a, b in blocks(offsets, STRIDE):
        low, high = int(offsets[a]), int(offsets[b])
        for base in range(low, max(high - length + 1, low + 1), STRIDE):
            top = min(high, base + STRIDE + length - 1)
            ends = np.minimum(offsets[a + 1 : b + 1], top) - base
            s, e, anchor, context = anchors(data[base:top], ends[ends > 0] if b == a + 1 else ends, length, key)
            if len(s):
                row = np.searchsorted(offsets, s + base, "right") - 1
                yield row, s + base - offsets[row], e + base - offsets[row], anchor, context


def _dense(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of the keys and each one's rank among distinct keys, from 1."""
    order = np.argsort(keys)
    sorted_keys = keys[order]
    ranks = np.empty(len(keys), np.uint32)
    ranks[order] = np.cumsum(np.concatenate(([1], sorted_keys[1:] != sorted_keys[:-1])), dtype=np.uint32) if len(keys) else 0
    return order, ranks


def suffix_ranks(data: np.ndarray, depth: int) -> list[tuple[int, np.ndarray]]:
    """Ranks of all suffixes by their first 8, 16, 32 ... bytes, at most ``depth``."""
    n = len(data)
    wide = np.zeros(n + 8, U64)
    wide[:n] = data
    keys = np.zeros(n, U64)
    for j in range(8):
        keys = (keys << U64(8)) | wide[j : j + n]
    levels = [(8, _dense(keys)[1])]
    while levels[-1][0] * 2 <= depth:
        d, ranks = levels[-1]
        after = np.zeros(n, U64)
        after[: n - d] = ranks[d:]
        levels.append((2 * d, _dense((ranks.astype(U64) << U64(32)) | after)[1]))
    return levels


def suffix_order(levels: list[tuple[int, np.ndarray]], starts: np.ndarray, depth: int) -> np.ndarray:
    """``starts`` in the order of their first ``depth`` bytes; all have that many."""
    d, ranks = levels[-1]
    return starts[np.argsort((ranks[starts].astype(U64) << U64(32)) | ranks[starts + depth - d], kind="stable")]


def common_prefix(levels: list[tuple[int, np.ndarray]], data: np.ndarray, a: np.ndarray, b: np.ndarray, depth: int) -> np.ndarray:
    """Length of what the strings at a and b share, at most ``depth``."""
    out = np.zeros(len(a), np.int64)
    going = np.ones(len(a), bool)
    top = levels[-1][0]
    for d, ranks in [levels[-1]] * (depth // top) + levels[-2::-1]:
        can = going & (out + d <= depth)
        x, y = a[can] + out[can], b[can] + out[can]
        same = ranks[x] == ranks[y]
        out[np.flatnonzero(can)[same]] += d
    for _ in range(8):
        x, y = np.minimum(a + out, len(data) - 1), np.minimum(b + out, len(data) - 1)
        going &= (out < depth) & (data[x] == data[y])
        out += going
    return out


def longest_factors(shared: np.ndarray, place: np.ndarray, least: int) -> np.ndarray:
    """Longest previous factor of each entry of a suffix order.

    ``shared`` is the common prefix of each entry with the one before it, ``place``
    the entries' places in the text. The nearest entry on each side with a smaller place
    holds the longest earlier match on that side: larger ones are jumped over, and what the
    jump crosses bounds the match. Matches below ``least`` are not followed further.
    """
    n, best = len(place), np.zeros(len(place), np.int64)
    for side in (1, -1):
        # views by distance from this side: entry k's neighbour is k-1
        p, s = place[::side], np.concatenate(([0], shared[1:] if side == 1 else shared[:0:-1]))
        jump, bound = np.arange(n) - 1, s.copy()
        while True:
            live = np.flatnonzero((jump >= 0) & (bound >= least))
            live = live[p[jump[live]] > p[live]]
            if not len(live):
                break
            to = jump[live]
            bound[live], jump[live] = np.minimum(bound[live], bound[to]), jump[to]
        found = np.where(jump >= 0, bound, 0)
        best = np.maximum(best, found[::side])
    return best


def repeated_windows(texts: list[bytes], runs: list[int], places: list[int], length: int, keep_first: bool) -> list[np.ndarray]:
    """For each context, which of its ``runs`` first windows repeat (a flag for each).

    ``places`` orders the contexts as they stand in the corpus.
    """
    data = np.frombuffer(b"".join(texts), np.uint8)
    sizes = np.array([len(x) for x in texts])
    begins = np.cumsum(sizes) - sizes
    counts = np.array(runs)
    total = np.cumsum(counts) - counts
    starts = np.repeat(begins - total, counts) + np.arange(counts.sum())
    rank = np.empty(len(texts), np.int64)
    rank[sorted(range(len(texts)), key=places.__getitem__)] = np.arange(len(texts))
    levels = suffix_ranks(data, length)
    order = suffix_order(levels, starts, length)
    which = np.searchsorted(begins, order, "right") - 1
    place = rank[which] * (int(sizes.max()) + 1) + (order - begins[which])
    shared = np.concatenate(([0], common_prefix(levels, data, order[:-1], order[1:], length)))
    hit = longest_factors(shared, place, length) >= length
    if not keep_first:
        hit |= longest_factors(shared, -place, length) >= length
    flags = np.zeros(len(data), bool)
    flags[order[hit]] = True
    return [flags[b : b + k] for b, k in zip(begins, runs, strict=True)]


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    edges = np.flatnonzero(np.diff(np.concatenate(([0], flags.astype(np.int8), [0]))))
    return list(zip(edges[::2].tolist(), (edges[1::2] - 1).tolist(), strict=True))


CONTEXT = "anchor bigint, chunk int, chunks int, context bigint, n int, place string, body binary"
RUNS = "anchor bigint, context bigint, low int, high int"
RUN_SCHEMA = pa.schema([("anchor", pa.int64()), ("context", pa.int64()), ("low", pa.int32()), ("high", pa.int32())])


def _scan(length: int, key: Key):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = buffers(batch.column("text"))
            t1, ids = batch.column("t1").to_numpy(), batch.column("doc_id")
            for row, a, b, anchor, context in scan_windows(data, offsets, length, key):
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(row)), pa.array(t1[row]), pa.array(a.astype(np.int32)), pa.array((b - a + 1).astype(np.int32)), pa.array(anchor), pa.array(context)], ["doc_id", "t1", "first", "n", "anchor", "context"])
        trim()

    return run


def _cut_contexts(length: int):
    names = ["anchor", "chunk", "chunks", "context", "n", "place", "body"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, wanted in zip(batch.column("text").to_pylist(), batch.column("wanted").to_pylist(), strict=True):
                raw = text.encode()
                for w in wanted:
                    one, start = w["one"], w["one"]["first"]
                    low = -(2**63)
                    place = f"{(low if one['doc_id'] is None else one['doc_id']) - low:020d} {one['t1'] - low:020d} {start:012d}"  # sorts as the numbers do
                    out.append((w["anchor"], w["chunk"], w["chunks"], w["context"], one["n"], place, raw[start : start + one["n"] - 1 + length]))
            if out:
                types = (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.string(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names)

    return run


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple[int, int], list[tuple]]]:
    """Rows of each (anchor, chunk) from a stream sorted by them; equal contexts come once."""
    key, rows, seen = None, [], set()
    for batch in batches:
        for row in zip(*[batch.column(c).to_pylist() for c in ("anchor", "chunk", "context", "n", "place", "body")], strict=True):
            if row[:2] != key:
                if rows:
                    yield key, rows
                key, rows, seen = row[:2], [], set()
            if row[2] not in seen:
                seen.add(row[2])
                rows.append(row)
    if rows:
        yield key, rows


def _in_suffix_order(length: int, keep_first: bool, batch_bytes: int = 1 << 20):
    def settle(rows: list[tuple]) -> pa.RecordBatch:
        flags = repeated_windows([r[5] for r in rows], [r[3] for r in rows], [r[4] for r in rows], length, keep_first)
        out = [(r[0], r[2], a, b) for r, f in zip(rows, flags, strict=True) for a, b in _runs(f)]
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [[]] * 4, RUN_SCHEMA, strict=True)], schema=RUN_SCHEMA)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for _, rows in _groups(batches):
            if len(rows) > 1:
                held += rows
                size += sum(len(r[5]) for r in rows)
            if size >= batch_bytes:
                yield settle(held)
                held, size = [], 0
        if held:
            yield settle(held)

    return run


def _window_hashes(body: bytes, n: int, length: int, key: Key) -> np.ndarray:
    return Doubled(np.frombuffer(body, np.uint8), length, key).of(np.arange(n), length)


def _chunk_hashes(length: int, parts: int, key: Key):
    """Distinct window hashes of each chunk, as sorted runs dealt by the hash's range."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (anchor, chunk), rows in _groups(batches):
            values = np.unique(np.concatenate([_window_hashes(r[5], r[3], length, key) for r in rows]))
            at = np.searchsorted(values >> U64(32), [((p << 32) + parts - 1) // parts for p in range(parts + 1)])
            out = [(p, anchor, chunk, b - a, pack_sorted(values[a:b])) for p, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True)) if b > a]
            types = (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], ["part", "anchor", "chunk", "m", "run"])

    return run


def _across_chunks(keep_first: bool):
    """Of the runs of one hash range: what each chunk holds that another (earlier) one holds too."""
    def run(table: pa.Table) -> pa.Table:
        rows = table.select(["anchor", "chunk", "m", "run"]).to_pylist()
        rows.sort(key=lambda r: (r["anchor"], r["chunk"]))
        sets = [unpack_sorted(r["run"], r["m"]) for r in rows]
        values = np.concatenate(sets)
        owner = np.repeat(np.arange(len(rows)), [len(x) for x in sets])
        order = np.argsort(values, kind="stable")
        v, o = values[order], owner[order]
        same = v[1:] == v[:-1]
        back = np.concatenate(([False], same))
        hit = back if keep_first else back | np.concatenate((same, [False]))
        out = []
        by = np.argsort(o[hit], kind="stable")
        owners, found = o[hit][by], v[hit][by]
        for i in np.unique(owners).tolist():
            mine = np.sort(found[owners == i])
            out.append((rows[i]["anchor"], rows[i]["chunk"], len(mine), pack_sorted(mine)))
        return _table(out)

    def _table(out: list[tuple]) -> pa.Table:
        types = (pa.int64(), pa.int32(), pa.int64(), pa.binary())
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True) if out else [[]] * 4, types, strict=True)], names=["anchor", "chunk", "m", "run"])

    return run


def _match_chunks(length: int, key: Key):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for anchor, context, n, body, runs in zip(*[batch.column(c).to_pylist() for c in ("anchor", "context", "n", "body", "runs")], strict=True):
                known = np.concatenate([unpack_sorted(r["run"], r["m"]) for r in runs])
                out += [(anchor, context, a, b) for a, b in _runs(np.isin(_window_hashes(body, n, length, key), known))]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [[]] * 4, RUN_SCHEMA, strict=True)], schema=RUN_SCHEMA)

    return run


def repeated_spans(docs: DataFrame, length: int = 400, keep_first: bool = True, work: Scratch | None = None) -> DataFrame:
    """t1 (hash of doc_id and text) and its removed byte spans (a, b), sorted; they may overlap."""
    spark = docs.sparkSession
    work, key = work or Scratch(spark, "suffix-dedup"), new_key()
    rows = only(docs, doc_id="bigint", text="string")
    rows = rows.select("doc_id", "text", row_hashes(F.col("doc_id"), F.col("text"))["t1"].alias("t1"))
    found = work.save(rows.mapInArrow(_scan(length, key), "doc_id bigint, t1 bigint, first int, n int, anchor bigint, context bigint"), "anchors")
    contexts = found.groupBy("anchor", "context").agg(F.count("*").alias("copies"), F.min(F.struct("doc_id", "t1", "first", "n")).alias("one"))
    contexts = work.save(contexts, "contexts")
    shared = contexts.groupBy("anchor").agg(F.count("*").alias("kinds"), F.min("one.doc_id").alias("low"), F.max("one.doc_id").alias("high"), F.max("one.first").alias("last")).where("kinds > 1")
    chunks = F.ceil(F.col("kinds") / CHUNK_CONTEXTS).cast("int")
    share = (F.coalesce("one.doc_id", "low", F.lit(0)) - F.coalesce("low", F.lit(0))) / (F.coalesce(F.col("high") - F.col("low"), F.lit(0)) + 1)
    # where all lie in one document, by their place in it; else those of one document stay together
    share = F.when(F.col("low") == F.col("high"), F.col("one.first") / (F.col("last") + 1)).otherwise(share)
    wanted = contexts.join(shared, "anchor").withColumn("chunks", chunks).withColumn("chunk", F.floor(share * F.col("chunks")).cast("int"))
    wanted = wanted.groupBy(F.col("one.t1").alias("t1")).agg(
        F.collect_list(F.struct("anchor", "chunk", "chunks", "context", "one")).alias("wanted")
    )
    bodies = rows.select("t1", "text").join(wanted, "t1").select("text", "wanted").mapInArrow(_cut_contexts(length), CONTEXT)
    bodies = work.save(bodies, "bodies")
    dealt = bodies.repartition(pieces(spark), "anchor", "chunk").sortWithinPartitions("anchor", "chunk", "context")
    runs = dealt.mapInArrow(_in_suffix_order(length, keep_first), RUNS)
    many = bodies.where("chunks > 1")
    windows = many.agg(F.sum("n")).first()[0]
    if windows:
        parts = max(pieces(spark), -(-windows // PART_WINDOWS))
        hashes = many.repartition(pieces(spark), "anchor", "chunk").sortWithinPartitions("anchor", "chunk", "context")
        hashes = hashes.mapInArrow(_chunk_hashes(length, parts, key), "part int, anchor bigint, chunk int, m bigint, run binary")
        across = hashes.repartition(parts, "part").groupBy("part").applyInArrow(_across_chunks(keep_first), "anchor bigint, chunk int, m bigint, run binary")
        across = across.groupBy("anchor", "chunk").agg(F.collect_list(F.struct("m", "run")).alias("runs"))
        runs = runs.unionAll(many.join(across, ["anchor", "chunk"]).mapInArrow(_match_chunks(length, key), RUNS))
    runs = work.save(runs, "runs")

    # a context's runs hold for all its copies; copies but the first (all, if none is kept) go whole
    keys = ["anchor", "context"]
    partly = found.join(runs, keys).select("t1", (F.col("first") + F.col("low")).alias("a"), (F.col("first") + F.col("high") + length).alias("b"))
    twice = contexts.where("copies > 1").select(*keys, F.col("one.t1").alias("one"), F.col("one.first").alias("one_first"))
    whole = found.join(twice, keys)
    if keep_first:
        whole = whole.where((F.col("t1") != F.col("one")) | (F.col("first") != F.col("one_first")))
    whole = whole.select("t1", F.col("first").alias("a"), (F.col("first") + F.col("n") - 1 + length).alias("b"))
    spans = partly.unionAll(whole).groupBy("t1").agg(F.array_sort(F.collect_set(F.struct("a", "b"))).alias("s"))
    return spans.select("t1", F.col("s").alias("spans"))


def _kept(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out = []
        for doc_id, text, spans in zip(*[batch.column(c).to_pylist() for c in ("doc_id", "text", "spans")], strict=True):
            raw, at, kept, n = (text or "").encode(), 0, [], 0
            end = -1
            for s in spans or []:
                n += s["a"] > end  # spans that touch or overlap are one
                if s["a"] > at:
                    kept.append(raw[at : s["a"]])
                at = max(at, s["b"])
                end = max(end, s["b"])
            kept.append(raw[at:])
            rest = b"".join(kept)
            out.append((doc_id, len(raw), len(raw) - len(rest), n, hashlib.sha256(rest).hexdigest(), rest.decode("utf-8", "replace")))
        types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string())
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True) if out else [[]] * 6, types, strict=True)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept_text"])


def remove_repeats(docs: DataFrame, length: int = 400, keep_first: bool = True) -> DataFrame:
    """One row for each document: doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept_text."""
    work = Scratch(docs.sparkSession, "suffix-dedup")
    spans = work.save(repeated_spans(docs, length, keep_first, work), "spans")
    work.drop("anchors", "contexts", "bodies", "runs")
    rows = only(docs, doc_id="bigint", text="string")
    rows = rows.withColumn("t1", row_hashes(F.col("doc_id"), F.col("text"))["t1"]).join(spans, "t1", "left")
    return rows.select("doc_id", "text", "spans").mapInArrow(_kept, "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, kept_text string")
