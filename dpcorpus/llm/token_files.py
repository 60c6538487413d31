"""Token ids in binary files of fixed bit width.

A file holds documents in order. Each id takes as many bits as the vocabulary needs,
lowest bit first, so eight ids always fill whole bytes and any document can be read by
itself: its bits lie at a place known from the number of ids before it. Documents come
in blocks; a block's first id, document and byte are listed at the end of the file.

Layout, little-endian: 8 bytes magic; then the blocks' payloads; then the footer: doc_ids
(int64), null flags (uint8), ids of each document (uint32), block table (three uint64 a
block: first document, first id, byte); and the tail: bits, block count, documents, ids, and the
footer's byte (five uint64).

``write`` sorts documents into ranges by doc_id and writes one file a range, to a name
of its own for each task attempt; only files listed in the manifest count, so tasks may be
retried. The files' folder is any that pyarrow's filesystems reach.

Edge cases: null and empty texts have the end id alone; null doc_ids come first; rows with
the same doc_id follow each other, ordered by text; an empty table gives files without documents
or no file; other columns are ignored.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpcorpus.llm.common import Scratch, only, pieces
from dpcorpus.llm.tokens import encoded_blocks, encoder

MAGIC = b"TOKBITS1"
#: Ids in a block, a multiple of 8.
BLOCK_IDS = 1 << 16


def width(vocabulary: int) -> int:
    """Bits that every id below ``vocabulary`` fits in."""
    return max(1, (vocabulary - 1).bit_length())


def pack(ids: np.ndarray, bits: int) -> bytes:
    """Ids as ``bits`` bits each, padded with zeros to a multiple of eight ids."""
    if bits in (8, 16, 32):
        short = np.zeros(-(-len(ids) // 8) * 8, f"<u{bits // 8}")
        short[: len(ids)] = ids
        return short.tobytes()
    eights = np.zeros((-(-len(ids) // 8), 8), np.uint64)
    eights.reshape(-1)[: len(ids)] = ids
    out = np.zeros((len(eights), bits), np.uint8)
    for j in range(8):
        for k in range(j * bits // 8, ((j + 1) * bits - 1) // 8 + 1):
            shift = j * bits - 8 * k
            moved = eights[:, j] << np.uint64(shift) if shift >= 0 else eights[:, j] >> np.uint64(-shift)
            out[:, k] |= (moved & np.uint64(255)).astype(np.uint8)
    return out.tobytes()


def unpack(data: bytes, bits: int, n: int) -> np.ndarray:
    """The first ``n`` ids of packed bytes that start at a multiple of eight ids."""
    if bits in (8, 16, 32):
        return np.frombuffer(data, f"<u{bits // 8}", n).astype(np.uint32)
    rows = np.frombuffer(data, np.uint8, -(-n // 8) * bits).reshape(-1, bits).astype(np.uint64)
    out = np.zeros((len(rows), 8), np.uint64)
    for j in range(8):
        for k in range(j * bits // 8, ((j + 1) * bits - 1) // 8 + 1):
            shift = j * bits - 8 * k
            out[:, j] |= rows[:, k] >> np.uint64(shift) if shift >= 0 else rows[:, k] << np.uint64(-shift)
    return (out & np.uint64((1 << bits) - 1)).astype(np.uint32).reshape(-1)[:n]


class TokenWriter:
    """Writes one file, block by block."""

    def __init__(self, stream, bits: int):
        self.stream, self.bits = stream, bits
        self.doc_ids: list[int | None] = []
        self.sizes: list[int] = []
        self.table: list[tuple[int, int, int]] = []
        self.held, self.n_held, self.n_ids, self.at = [], 0, 0, len(MAGIC)
        stream.write(MAGIC)

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self.doc_ids.append(doc_id)
        self.sizes.append(len(ids))
        self.held.append(ids)
        self.n_held += len(ids)
        if self.n_held >= BLOCK_IDS:
            self._flush(last=False)

    def _flush(self, last: bool) -> None:
        if not self.n_held:
            return
        ids = np.concatenate(self.held)
        n = len(ids) if last else len(ids) // 8 * 8
        data = pack(ids[:n], self.bits)
        self.table.append((len(self.doc_ids), self.n_ids, self.at))
        self.stream.write(data)
        self.at, self.n_ids = self.at + len(data), self.n_ids + n
        self.held, self.n_held = [ids[n:]], len(ids) - n

    def close(self) -> tuple[int, int]:
        self._flush(last=True)
        self.stream.write(np.array([x or 0 for x in self.doc_ids], "<i8").tobytes())
        self.stream.write(np.array([x is None for x in self.doc_ids], np.uint8).tobytes())
        self.stream.write(np.array(self.sizes, "<u4").tobytes())
        self.stream.write(np.array(self.table, "<u8").tobytes())
        self.stream.write(struct.pack("<5Q", self.bits, len(self.table), len(self.doc_ids), self.n_ids, self.at))
        return len(self.doc_ids), self.n_ids


class TokenReader:
    """Reads a file as a whole, block by block, or any of its documents."""

    def __init__(self, source):
        self.source = source
        size = source.size()
        source.seek(size - 40)
        self.bits, blocks, n, self.n_ids, footer = struct.unpack("<5Q", source.read(40))
        source.seek(footer)
        data = source.read(size - 40 - footer)
        ids, nulls = np.frombuffer(data, "<i8", n), np.frombuffer(data, np.uint8, n, 8 * n)
        self.doc_ids = [None if gone else int(x) for x, gone in zip(ids, nulls, strict=True)]
        self.starts = np.concatenate(([0], np.cumsum(np.frombuffer(data, "<u4", n, 9 * n), dtype=np.int64)))
        self.table = np.frombuffer(data, "<u8", 3 * blocks, 13 * n).reshape(-1, 3).astype(np.int64)

    def _ids(self, a: int, b: int) -> np.ndarray:
        """Ids from a to b; all blocks but the last hold a multiple of eight, so bytes follow from ids."""
        low = a // 8
        self.source.seek(len(MAGIC) + low * self.bits)
        return unpack(self.source.read((-(-b // 8) - low) * self.bits), self.bits, b - 8 * low)[a - 8 * low :]

    def document(self, i: int) -> np.ndarray:
        return self._ids(int(self.starts[i]), int(self.starts[i + 1]))

    def documents(self) -> Iterator[tuple[int | None, int, np.ndarray]]:
        """(doc_id, ids before it in this file, its ids), about a block at a time."""
        n, i = len(self.doc_ids), 0
        while i < n:
            j = max(i + 1, int(np.searchsorted(self.starts, self.starts[i] + BLOCK_IDS, "right")) - 1)
            ids, base = self._ids(int(self.starts[i]), int(self.starts[j])), int(self.starts[i])
            for k in range(i, j):
                yield self.doc_ids[k], int(self.starts[k]), ids[self.starts[k] - base : self.starts[k + 1] - base]
            i = j


def _write_part(path: str, tokenizer: str, end_id: int | None, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        name = f"{path}/part-{part:06d}-{uuid.uuid4().hex}.tok"
        store, at = pafs.FileSystem.from_uri(name)
        store.create_dir(at.rpartition("/")[0], recursive=True)
        end = np.array([] if end_id is None else [end_id], np.uint32)
        with store.open_output_stream(at) as stream:
            out = TokenWriter(stream, bits)
            for batch in batches:
                doc_ids = batch.column("doc_id").to_pylist()
                for a, ids, sizes in encoded_blocks(tokenizer, batch.column("text")):
                    to = np.cumsum(sizes)
                    for i, (x, y) in enumerate(zip(to - sizes, to, strict=True)):
                        out.add(doc_ids[a + i], np.concatenate([ids[x:y], end]))
            n_docs, n_ids = out.close()
        yield pa.RecordBatch.from_pydict({"part": [part], "file": [name], "n_docs": [n_docs], "n_ids": [n_ids]})

    return run


def write(docs: DataFrame, path: str, tokenizer: str, end_id: int | None = 2) -> DataFrame:
    """Writes the files and returns their manifest: part, file, n_docs, n_ids, first_id.

    Texts are shuffled once, to their range of doc_ids. The manifest has a row for each
    file; first_id, the ids in all files before, is summed over it on the driver.
    """
    spark = docs.sparkSession
    bits = width(max(encoder(tokenizer).vocabulary, (end_id or 0) + 1))
    rows = only(docs, doc_id="bigint", text="string").withColumn("tie", F.xxhash64("text"))
    rows = rows.repartitionByRange(pieces(spark), "doc_id", "tie").sortWithinPartitions("doc_id", "tie", "text").drop("tie")
    made = rows.mapInArrow(_write_part(path, tokenizer, end_id, bits), "part bigint, file string, n_docs bigint, n_ids bigint")
    files, first = [], 0
    for row in sorted(made.collect(), key=lambda r: r["part"]):
        files.append((*row, first))
        first += row["n_ids"]
    return spark.createDataFrame(files, "part bigint, file string, n_docs bigint, n_ids bigint, first_id bigint")


def _read_files(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for name, first in zip(batch.column("file").to_pylist(), batch.column("first_id").to_pylist(), strict=True):
            store, at = pafs.FileSystem.from_uri(name)
            with store.open_input_file(at) as source:
                rows = [(d, first + s, len(x), zlib.crc32(x.astype("<u4").tobytes())) for d, s, x in TokenReader(source).documents()]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["doc_id", "start", "n_tokens", "ids_crc32"])


def digest(manifest: DataFrame) -> DataFrame:
    """One row for each document in the files: doc_id, start, n_tokens, ids_crc32."""
    n = max(1, manifest.count())
    return manifest.select("file", "first_id").repartition(n, "file").mapInArrow(_read_files, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def scratch_path(spark: SparkSession) -> str:
    path = Scratch(spark, "token-files").root
    return path if "://" in path else path.replace("file:", "file://", 1) if path.startswith("file:") else f"file://{path}"
