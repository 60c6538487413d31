"""Whole-text encoding with public tokenizers, with a cache of units.

Both tokenizers cut a text at white space before anything else, so the ids of a text
are the ids of its units (words with the white space that belongs to them) in a row.
Units repeat: a worker finds a block's units in its bytes, names them by a 64-bit hash, and
the library encodes each unit once; the rest is array lookups. Which units a tokenizer
allows is read from its own description; one that allows none is called on whole texts.
"""

from __future__ import annotations

import json
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from dpcorpus.llm.textkernels import BLANK, U64, new_key, same_spans, span_hashes, text_blocks, word_spans

#: Units whose ids a worker keeps, about 50 bytes each; further ones are encoded when met.
CACHED_UNITS = 1_000_000
#: New units that are looked up apart before they join the sorted main table.
RECENT_UNITS = 50_000
#: Longer units are not kept.
CACHED_BYTES = 64
#: Bytes of text that are encoded at once; a longer text is cut between words.
STRIDE = 1 << 20
#: Units or texts that the library is given at once.
DIRECT = 4096
#: White space beyond ASCII: where it occurs, a text is encoded whole.
WIDE_BLANKS = [0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
_encoders: dict[str, Encoder] = {}


def _kind(description: dict) -> str | None:
    """'word': white space is dropped; 'byte': a blank belongs to the word behind it."""
    before = description.get("pre_tokenizer") or {}
    if before.get("type") == "ByteLevel" and before.get("use_regex") and not before.get("add_prefix_space") and not description.get("normalizer"):
        return "byte"
    first = (before.get("pretokenizers") or [{}])[0]
    if first.get("type") == "Split" and first.get("behavior") == "Removed" and first.get("invert") and r"[^\s\p{L}\p{N}]+" in first["pattern"].get("Regex", ""):
        return "word"
    return None


def byte_units(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of units that cover all bytes.

    White space before a word is cut before its last character; that one joins the word
    if it is a blank and else stands alone.
    """
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    inside = ~BLANK[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    start = edge[:n].copy()
    turn = np.flatnonzero((inside[1:] != inside[:-1]) & ~edge[1:n]) + 1
    words, gaps = turn[inside[turn]], turn[~inside[turn]]
    start[gaps] = True
    start[words - 1] = True
    start[words[data[words - 1] != 0x20]] = True
    starts = np.flatnonzero(start)
    return starts, np.append(starts[1:], n)


class Arena:
    """Values of strings, one after the other in one array that grows by half."""

    def __init__(self, dtype):
        self.flat, self.size = np.zeros(1 << 16, dtype), 0

    def put(self, values: np.ndarray) -> None:
        """Writes the values behind the others, where the next ones will overwrite them."""
        if self.size + len(values) > len(self.flat):
            self.flat = np.concatenate([self.flat[: self.size], np.zeros(max(len(values), self.size // 2), self.flat.dtype)])
        self.flat[self.size : self.size + len(values)] = values

    def add(self, values: np.ndarray) -> int:
        """Where the values start."""
        self.put(values)
        self.size += len(values)
        return self.size - len(values)


class Units:
    """Sorted hashes; for each unit the place of its ids and of its bytes, and how many there are."""

    def __init__(self):
        self.hashes, self.about = np.zeros(0, U64), np.zeros((0, 4), np.int32)

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.hashes):
            return np.zeros(len(hashes), np.int64), np.zeros(len(hashes), bool)
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return at, self.hashes[at] == hashes

    def add(self, hashes: np.ndarray, about: np.ndarray) -> None:
        at = np.searchsorted(self.hashes, hashes)
        self.hashes, self.about = np.insert(self.hashes, at, hashes), np.insert(self.about, at, about, axis=0)


class Encoder:
    """Encodes blocks of texts to one array of ids and the number of ids of each text.

    Hashes only find units: a unit's ids are used after its bytes have been compared, and a
    block in which two units share a hash is left to the library.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            description = json.load(f)
        self.kind = _kind(description)
        # strings at which units would not stand apart
        self.whole = [chr(x).encode() for x in WIDE_BLANKS] + [x["content"].encode() for x in description["added_tokens"]]
        # bytes that some such string starts with: texts without them need no search
        self.leads = np.isin(np.arange(256), [x[0] for x in self.whole])
        self.vocabulary, self.key = self.library.get_vocab_size(), new_key()
        self.ids, self.bytes = Arena(np.uint32), Arena(np.uint8)
        self.main, self.recent = Units(), Units()

    def direct(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids, sizes = [], []
        for a in range(0, len(texts), DIRECT):
            found = [x.ids for x in self.library.encode_batch_fast(texts[a : a + DIRECT], add_special_tokens=False)]
            sizes.append(np.fromiter(map(len, found), np.int64, len(found)))
            ids.append(np.fromiter((i for x in found for i in x), np.uint32, int(sizes[-1].sum())))
        return (np.concatenate(ids), np.concatenate(sizes)) if ids else (np.zeros(0, np.uint32), np.zeros(0, np.int64))

    def _keep(self, hashes: np.ndarray, ids: np.ndarray, sizes: np.ndarray, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        """Remembers new units (ascending hashes) while there is room."""
        short = np.flatnonzero(ends - starts <= CACHED_BYTES)
        short = short[: max(0, CACHED_UNITS - len(self.main.hashes) - len(self.recent.hashes))]
        if not len(short):
            return
        to = np.cumsum(sizes)
        mine, n = _ranges((to - sizes)[short], sizes[short]), (ends - starts)[short]
        about = np.stack([self.ids.add(ids[mine]) + np.cumsum(sizes[short]) - sizes[short], sizes[short], self.bytes.add(data[_ranges(starts[short], n)]) + np.cumsum(n) - n, n], 1)
        self.recent.add(hashes[short], about.astype(np.int32))
        if len(self.recent.hashes) > RECENT_UNITS:
            self.main.add(self.recent.hashes, self.recent.about)
            self.recent = Units()

    def _odd(self, data: np.ndarray, raw: bytes) -> bool:
        return bool(self.leads[data].any()) and any(x in raw for x in self.whole)

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        raw = data.tobytes()
        whole = lambda: self.direct([raw[a:b].decode() for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)])
        if self.kind is None or (self.kind == "byte" and self._odd(data, raw)):
            return whole()
        starts, ends = byte_units(data, offsets) if self.kind == "byte" else word_spans(data, offsets)[:2]
        names, first, unit = np.unique(span_hashes(data, starts, ends, self.key), return_index=True, return_inverse=True)
        if not same_spans(data, starts, ends - starts, data, starts[first[unit]], (ends - starts)[first[unit]]):
            return whole()
        starts_of, ends_of = starts[first], ends[first]
        length, place = np.zeros(len(names), np.int64), np.zeros(len(names), np.int64)
        rest = np.arange(len(names))
        for table in (self.main, self.recent):
            at, known = table.find(names[rest])
            about, mine = table.about[at[known]].astype(np.int64), rest[known]
            if not same_spans(data, starts_of[mine], (ends_of - starts_of)[mine], self.bytes.flat, about[:, 2], about[:, 3]):
                return whole()
            place[mine], length[mine] = about[:, 0], about[:, 1]
            rest = rest[~known]
        ids, sizes = self.direct([raw[a:b].decode() for a, b in zip(starts_of[rest].tolist(), ends_of[rest].tolist(), strict=True)])
        # new ids stand behind the kept ones for the lookup, before some are kept there
        place[rest], length[rest] = self.ids.size + np.cumsum(sizes) - sizes, sizes
        self.ids.put(ids)
        out = self.ids.flat[_ranges(place[unit], length[unit])]
        self._keep(names[rest], ids, sizes, data, starts_of[rest], ends_of[rest])
        total = np.concatenate(([0], np.cumsum(length[unit])))
        return out, np.diff(total[np.searchsorted(starts, offsets)])

    def encode_long(self, data: np.ndarray) -> np.ndarray:
        """Ids of one text, stride by stride. A cut lies before a blank between two words: there a unit starts in any case."""
        if self.kind is None or (self.kind == "byte" and self._odd(data, data.tobytes())):
            return self.encode(data, np.array([0, len(data)]))[0]
        out, a, n = [], 0, len(data)
        while a < n:
            b = min(n, a + STRIDE)
            while b < n:
                part = data[b - 1 : b + STRIDE]
                cut = np.flatnonzero((part[1:-1] == 0x20) & ~BLANK[part[:-2]] & ~BLANK[part[2:]])
                if len(cut):
                    b += int(cut[0])
                    break
                b = min(n, b + STRIDE)
            out.append(self.encode(data[a:b], np.array([0, b - a]))[0])
            a = b
        return np.concatenate(out) if out else np.zeros(0, np.uint32)


def _ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The places from each start on, as many as its size, one range after the other."""
    total = np.cumsum(sizes)
    return np.repeat(starts - (total - sizes), sizes) + np.arange(int(total[-1]) if len(total) else 0)


def encoder(path: str) -> Encoder:
    """One encoder for each worker process and file."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def encoded_blocks(path: str, column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, ids, ids of each row) for blocks of about ``STRIDE`` bytes; a longer text is a block."""
    tool = encoder(path)
    for a, b, data, offsets in text_blocks(column, STRIDE):
        if len(data) > STRIDE:
            ids = tool.encode_long(data)
            yield a, ids, np.array([len(ids)])
        else:
            yield a, *tool.encode(data, offsets)
