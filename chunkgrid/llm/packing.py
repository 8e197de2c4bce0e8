"""Hierarchical packing of documents into token windows of several lengths.

Full windows of the longest tier are cut off long documents. What remains of each document is routed to
the shortest tier that holds it, and each tier is packed into windows of its own length: its longest
piece opens a window, the gap is filled by the longest pieces that fit, of the same tier and then of
shorter ones, and what no whole piece fits is filled by the head of a piece that is cut. So windows are
full; only the last of a partition are of lower powers of two. The windows of a length are dealt to step
groups of equally many tokens by their attention cost, so that the steps of a pool cost about the same.

A partition is packed where it is tokenised: nothing is shuffled, and a retried task gives the same.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right, insort
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from chunkgrid.llm import bytetext
from chunkgrid.llm.store import lean
from chunkgrid.llm.tokens import Known, distinct

WINDOW = 1024
#: Lengths of windows, as shares of the longest: powers of two, so that none is padded.
TIERS = (8, 4, 2, 1)
END_ID = 0
#: Windows' worth of tokens that are packed and balanced together, and of a step group.
POOL = 512
GROUP = 8
CHUNK_BYTES = 1 << 19
KNOWN_MOST = 600_000
SCHEMA = "start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint, sequence_tokens bigint, step_group bigint"


SPECIAL = b"<|endoftext|>"
_ALNUM, _MARK = np.zeros(256, bool), np.zeros(256, bool)
_ALNUM[[c for c in range(128) if chr(c).isalnum()]] = True
_MARK[[c for c in range(33, 127) if not chr(c).isalnum()]] = True


class Encoder:
    """Ids of whole texts by a byte-level BPE of the tokenizers library, pre-tokens remembered.

    A text is cut where a run of ASCII white space begins, and between an ASCII letter or digit and
    the mark after it, which no pre-token of this pattern spans (the special token does: where it
    occurs marks don't cut). Texts that hold other white space are encoded whole.
    """

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.known = Known(KNOWN_MOST)
        self.ids, self.used = np.zeros(1 << 16, np.uint32), 0
        self.at, self.size, self.count = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int32), 0

    def _remember(self, texts: list[str]) -> np.ndarray:
        """Numbers of newly encoded pre-tokens."""
        found = [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        sizes = np.fromiter(map(len, found), np.int64, len(found))
        flat = np.fromiter((i for ids in found for i in ids), np.uint32, int(sizes.sum()))
        while self.used + len(flat) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        while self.count + len(texts) > len(self.at):
            self.at, self.size = np.concatenate([self.at, np.zeros_like(self.at)]), np.concatenate([self.size, np.zeros_like(self.size)])
        new = np.arange(self.count, self.count + len(texts))
        self.ids[self.used : self.used + len(flat)] = flat
        self.at[new], self.size[new] = self.used + np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes
        self.used, self.count = self.used + len(flat), self.count + len(texts)
        return new

    def _forget(self) -> None:
        self.known.clear()
        self.used = self.count = 0

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids and the n+1 offsets of the texts among them."""
        data, offsets = bytetext.valid(data, offsets)
        n = len(data)
        if n == 0:
            return np.zeros(0, np.uint32), np.zeros(len(offsets), np.int64)
        blank = bytetext.BLANK[data]
        opens = np.zeros(n + 1, bool)
        opens[1:n] = blank[1:] & ~blank[:-1]
        whole = data.tobytes()
        if SPECIAL not in whole:
            opens[1:n] |= _MARK[data[1:]] & _ALNUM[data[:-1]]
        lead = np.flatnonzero((data == 0xC2) | (data == 0xE1) | (data == 0xE2) | (data == 0xE3))
        lead = lead[lead + 1 < n]
        a, b = data[lead], data[lead + 1]
        c = data[np.minimum(lead + 2, n - 1)]
        odd = (a == 0xC2) & ((b == 0x85) | (b == 0xA0))
        odd |= ((a == 0xE1) & (b == 0x9A) & (c == 0x80)) | ((a == 0xE2) & (b == 0x81) & (c == 0x9F)) | ((a == 0xE3) & (b == 0x80) & (c == 0x80))
        odd |= (a == 0xE2) & (b == 0x80) & ((c <= 0x8A) | (c == 0xA8) | (c == 0xA9) | (c == 0xAF))
        for t in np.unique(np.searchsorted(offsets, lead[odd], "right") - 1):
            opens[offsets[t] : offsets[t + 1]] = False
        opens[offsets] = True
        starts = np.flatnonzero(opens[:n])
        ends = np.append(starts[1:], n)
        keys = bytetext.spans(data, starts, ends)
        number = self.known.find(keys, data, starts, ends)
        missing = np.flatnonzero(number < 0)
        if self.count + len(missing) > KNOWN_MOST:
            self._forget()
            missing = np.arange(len(keys))
        for at, every, group in distinct(keys, data, starts, ends, missing):
            new = self._remember([whole[s:e].decode("utf-8") for s, e in zip(starts[at].tolist(), ends[at].tolist(), strict=True)])
            self.known.add(keys[at], new, data, starts[at], ends[at])
            number[every] = new[group]
        sizes = self.size[number].astype(np.int64)
        base = np.concatenate([[0], np.cumsum(sizes)])
        ids = self.ids[np.repeat(self.at[number] - base[:-1], sizes) + np.arange(base[-1])]
        return ids, base[np.searchsorted(starts, offsets)]


@lru_cache(maxsize=2)
def encoder_of(path: str) -> Encoder:
    return Encoder(path)


def tiers_of(window: int = WINDOW) -> list[int]:
    """Lengths of windows, the shortest first."""
    return sorted({max(1, window // n) for n in TIERS})


def tier_of(length: int, window: int = WINDOW) -> int:
    """The shortest tier that holds so many tokens, at most the longest."""
    return next((t for t in tiers_of(window) if t >= length), window)


class Packer:
    """Packs the documents of one partition; pieces come out as rows of SCHEMA with the document's key."""

    def __init__(self, first_id: int, window: int = WINDOW, pool: int = POOL, group: int = GROUP):
        self.window, self.pool, self.group, self.next, self.groups = window, pool, group, first_id, first_id
        self.done: dict[int, list[list]] = {}  # length to windows: lists of pieces (document, start, ids)
        self.tiers: dict[int, list] = {t: [] for t in tiers_of(window)}  # sorted (length, number, document, start, ids)
        self.number = 0
        self.waiting = self.packed = 0  # tokens in the tiers, and in windows

    def add(self, doc: tuple, ids: np.ndarray) -> None:
        """doc: (key, tokens)."""
        at = 0
        while len(ids) - at >= self.window:
            self._close(self.window, [(doc, at, ids[at : at + self.window])])
            at += self.window
        if at < len(ids):
            self._route(doc, at, ids[at:])

    def _close(self, length: int, pieces: list) -> None:
        self.done.setdefault(length, []).append(pieces)
        self.packed += length

    def _route(self, doc, start, ids) -> None:
        self.number += 1
        insort(self.tiers[tier_of(len(ids), self.window)], (len(ids), self.number, doc, start, ids))
        self.waiting += len(ids)

    def _take(self, most: int):
        """The longest waiting piece of at most so many tokens, of the longest tier that has one."""
        for tier in sorted(self.tiers, reverse=True):
            held = self.tiers[tier]
            if held and held[0][0] <= most:
                x = held.pop(bisect_right(held, most, key=lambda x: x[0]) - 1)
                self.waiting -= x[0]
                return x
        return None

    def _cut(self, most: int):
        """The head of the shortest waiting piece, which is longer; its tail is routed again."""
        held = next(self.tiers[t] for t in sorted(self.tiers) if self.tiers[t])
        n, _, doc, start, ids = held.pop(0)
        self.waiting -= n
        self._route(doc, start + most, ids[most:])
        return (most, 0, doc, start, ids[:most])

    def _fill(self, size: int) -> list:
        """A window of exactly ``size`` tokens; there must be as many."""
        out, gap = [], size
        while gap:
            x = self._take(gap) or self._cut(gap)
            out.append(x[2:])
            gap -= x[0]
        return out

    def full(self) -> bool:
        return self.packed + self.waiting >= self.pool * self.window

    def settle(self, last: bool = False) -> list[tuple]:
        """Rows of what can be packed now; all of it if ``last``."""
        keep = 0 if last else 2 * self.window
        for tier in sorted(self.tiers, reverse=True):
            held = self.tiers[tier]
            while held and self.waiting >= tier + keep:
                self._close(tier, self._fill(tier))
        size = self.window
        while last and self.waiting:
            while size > self.waiting:
                size //= 2
            self._close(size, self._fill(size))
        rows = []
        for length in sorted(self.done, reverse=True):
            rows += self._dealt(length, self.done[length])
        self.done, self.packed = {}, 0
        return rows

    def _dealt(self, length: int, windows: list) -> list[tuple]:
        """Rows of windows of one length, dealt to step groups there and back in order of their cost."""
        cost = [sum(len(p[2]) ** 2 for p in w) for w in windows]
        order = sorted(range(len(windows)), key=lambda i: (-cost[i], i))
        n = -(-len(order) * length // (self.group * self.window))
        rows = []
        for place, i in enumerate(order):
            turn, k = divmod(place, n)
            offset = 0
            for doc, start, ids in windows[i]:
                crc = zlib.crc32(np.ascontiguousarray(ids, "<u4").tobytes())
                rows.append((*doc[:-1], start, len(ids), crc, doc[-1], self.next, offset, length, self.groups + (k if turn % 2 == 0 else n - 1 - k)))
                offset += len(ids)
            self.next += 1
        self.groups += n
        return rows


def pack(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """A row for each piece: doc_id and SCHEMA. Other columns are not read.

    A document is the ids of its text (null: empty) and one end id, so every document has a piece;
    rows with equal doc_id are separate documents. No table row, no piece.
    """
    names = ["doc_id", *[c.split()[0] for c in SCHEMA.split(", ")]]
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches):
        from pyspark import TaskContext

        encoder = encoder_of(path)
        packer = Packer(TaskContext.get().partitionId() << 40, window)

        def out(rows):
            columns = list(zip(*rows, strict=True)) or [[]] * len(names)
            return pa.RecordBatch.from_arrays([pa.array(columns[0], key_type), *[pa.array(c, pa.int64()) for c in columns[1:]]], names)

        key_type = pa.int64()
        for batch in batches:
            key_type = batch.column(0).type
            keys = batch.column(0).to_pylist()
            data, offsets = bytetext.raw(batch.column(1))
            for first, end, part, at in bytetext.chunks(data, offsets, CHUNK_BYTES):
                ids, place = encoder.encode(part, at)
                for i in range(first, end):
                    own = np.append(ids[place[i - first] : place[i - first + 1]], np.uint32(END_ID))
                    packer.add((keys[i], len(own)), own)
                if packer.full():
                    yield out(packer.settle())
        yield out(packer.settle(last=True))

    return lean(docs).select(doc_id, text).mapInArrow(run, f"doc_id {kind}, {SCHEMA}")


def query(spark, sf_dir: str) -> DataFrame:
    from chunkgrid import _tokenizer_assets

    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("byte_bpe_50k.json"))
