"""Token counts of whole texts by rank-synchronous merging of ragged numpy arrays.

A text is cut into pre-tokens at places that no vocabulary entry spans. The pre-tokens of a batch
that are not yet known stand behind one another in one array of symbols; each round finds the best
ranked pair of every pre-token and merges all its places at once, and pre-tokens with no pair left
leave. What survives is counted. Counts of known pre-tokens stay in the worker.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm import bytetext
from chunkgrid.llm.store import lean

LIMIT = 4096
CHUNK_BYTES = 1 << 19
#: A worker forgets its pre-tokens beyond so many, and keeps none of more bytes.
KNOWN_MOST, KNOWN_BYTES = 1_000_000, 128
NONE = np.iinfo(np.int64).max
MARK = "▁"  # stands for a space


class Pieces:
    """Merging rules of a sentencepiece BPE model with byte fallback."""

    def __init__(self, path: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        normal = [i for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_byte(i) or sp.is_unknown(i) or sp.is_unused(i))]
        score = {sp.id_to_piece(i): sp.get_score(i) for i in normal}
        chars = {c for p in score for c in p}
        self.symbols = {p: i for i, p in enumerate([*score, *sorted(chars - set(score))])}
        self.size = len(self.symbols)
        #: Symbols a single character can be, by code point; others are unknown.
        self.of_char = np.full(0x110000, -1, np.int32)
        for c in chars:
            self.of_char[ord(c)] = self.symbols[c]
        #: A character that is no entry is spelled in bytes.
        self.cost = np.ones(self.size, np.int64)
        for c in chars - set(score):
            self.cost[self.symbols[c]] = len(c.encode())
        levels = {s: i for i, s in enumerate(sorted(set(score.values()), reverse=True))}
        held: dict[int, int] = {}
        for s in score.values():
            held[levels[s]] = held.get(levels[s], 0) + 1
        keys, ranks, made = [], [], []
        for p, s in score.items():
            for i in range(1, len(p)):
                left, right = self.symbols.get(p[:i]), self.symbols.get(p[i:])
                if left is not None and right is not None:
                    keys.append(left * self.size + right)
                    ranks.append(levels[s])
                    made.append(self.symbols[p])
        order = np.argsort(keys)
        self.keys, self.ranks, self.made = (np.array(x, np.int64)[order] for x in (keys, ranks, made))
        #: Ranks that several entries share: there only the leftmost place is merged in a round.
        self.tied = np.zeros(len(levels) + 1, bool)
        for level, n in held.items():
            self.tied[level] = n > 1
        many = [p for p in score if len(p) > 1]
        #: Whether a text may be cut between two bytes: no entry holds the two characters side by side.
        cuts = np.ones((256, 256), bool)
        cuts[128:] = cuts[:, 128:] = False
        for p in many:
            q = p.replace(MARK, " ")
            for a, b in zip(q, q[1:], strict=False):
                if max(a, b) < "\x80":
                    cuts[ord(a), ord(b)] = False
        if not any(MARK in p.lstrip(MARK) for p in many):
            cuts[128:, 0x20] = True
        if not any("\n" in p for p in many):
            cuts[128:, 0x0A] = cuts[0x0A, 128:] = True
        self.cuts = cuts.ravel()

    def pairs(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank of each pair (NONE if it can't be merged) and its place in the rules."""
        key = left.astype(np.int64) * self.size + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        good = (self.keys[at] == key) & (left >= 0) & (right >= 0)
        return np.where(good, self.ranks[at], NONE), at

    def count(self, codes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Tokens of each pre-token; codes: their code points, with MARK for spaces."""
        n = len(offsets) - 1
        total = np.zeros(n, np.int64)
        unknown = self.of_char[codes] < 0
        spelled = 1 + (codes > 0x7F).astype(np.int64) + (codes > 0x7FF) + (codes > 0xFFFF)
        own = bytetext.owners(offsets)
        total += np.bincount(own[unknown], spelled[unknown], n).astype(np.int64)
        symbol = self.of_char[codes].astype(np.int64)
        while len(symbol):
            rank = np.full(len(symbol), NONE)
            place = np.zeros(len(symbol), np.int64)
            rank[:-1], place[:-1] = self.pairs(symbol[:-1], symbol[1:])
            last = np.append(own[1:] != own[:-1], True)
            rank[last] = NONE
            heads = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
            sizes = np.diff(np.append(heads, len(symbol)))
            best = np.repeat(np.minimum.reduceat(rank, heads), sizes)
            done = best == NONE
            if done.any():
                left = done & (symbol >= 0)
                total += np.bincount(own[left], self.cost[symbol[left]], n).astype(np.int64)
                keep = ~done
                symbol, rank, place, own, best = symbol[keep], rank[keep], place[keep], own[keep], best[keep]
                if not len(symbol):
                    break
            hit = rank == best
            index = np.arange(len(hit))
            # of places side by side every other one is merged, from the left
            opens = hit & ~np.append(False, hit[:-1])
            run = np.maximum.accumulate(np.where(opens, index, 0))
            merge = hit & ((index - run) % 2 == 0)
            if (tied := merge & self.tied[np.where(hit, rank, 0)]).any():
                at = np.flatnonzero(tied)
                merge[at[1:][own[at[1:]] == own[at[:-1]]]] = False
            at = np.flatnonzero(merge)
            symbol[at] = self.made[place[at]]
            keep = np.ones(len(symbol), bool)
            keep[at + 1] = False
            symbol, own = symbol[keep], own[keep]
        return total


class Known:
    """Pre-tokens with a number each, kept by a worker in an open-addressed table of numpy arrays.

    A pre-token is found by the hash of its bytes and told by the bytes themselves.
    """

    def __init__(self, most: int = KNOWN_MOST):
        self.most = most
        self.bits = max(4, int(2 * most - 1).bit_length())
        self.clear()

    def clear(self) -> None:
        self.count = self.used = 0
        self.slots = np.full(1 << self.bits, -1, np.int32)  # entry of each slot
        self.bytes = np.zeros(1 << 16, np.uint8)
        self.keys, self.values = np.zeros(1 << 10, np.uint64), np.zeros(1 << 10, np.int64)
        self.at, self.size = np.zeros(1 << 10, np.int64), np.zeros(1 << 10, np.int64)

    def _first(self, keys: np.ndarray) -> np.ndarray:
        return (keys >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, keys: np.ndarray, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """The number of each pre-token, -1 if it isn't there."""
        out = np.full(len(keys), -1, np.int64)
        at, slot = np.arange(len(keys)), self._first(keys)
        held = self.bytes[: self.used]
        while len(at):
            entry = self.slots[slot]
            filled = entry >= 0
            at, slot, entry = at[filled], slot[filled], entry[filled]
            hit = (self.keys[entry] == keys[at]) & (self.size[entry] == ends[at] - starts[at])
            maybe = np.flatnonzero(hit)
            if len(maybe):
                hit[maybe] = bytetext.same(data, starts[at[maybe]], held, self.at[entry[maybe]], self.size[entry[maybe]])
            out[at[hit]] = self.values[entry[hit]]
            at, slot = at[~hit], (slot[~hit] + 1) & ((1 << self.bits) - 1)
        return out

    def add(self, keys: np.ndarray, values: np.ndarray, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        """Pre-tokens that differ from each other and are not there yet; those of many bytes are not kept.

        Beyond ``most`` all others are forgotten first, and more than that are not kept.
        """
        keep = np.flatnonzero(ends - starts <= KNOWN_BYTES)
        if self.count + len(keep) > self.most:
            self.clear()
            keep = keep[: self.most]
        keys, values, starts, sizes = keys[keep], values[keep], starts[keep], (ends - starts)[keep]
        n, total = len(keys), int(sizes.sum())
        for name, need in (("bytes", self.used + total), *((k, self.count + n) for k in ("keys", "values", "at", "size"))):
            held = getattr(self, name)
            if need > len(held):
                setattr(self, name, np.concatenate([held, np.zeros(max(len(held), need - len(held)), held.dtype)]))
        base = np.concatenate([[0], np.cumsum(sizes)])
        self.bytes[self.used : self.used + total] = data[np.repeat(starts - base[:-1], sizes) + np.arange(total)]
        new = np.arange(self.count, self.count + n)
        self.keys[new], self.values[new], self.at[new], self.size[new] = keys, values, self.used + base[:-1], sizes
        self.count, self.used = self.count + n, self.used + total
        slot = self._first(keys)
        while len(new):
            free = self.slots[slot] < 0
            self.slots[slot[free]] = new[free]
            lost = self.slots[slot] != new
            new, slot = new[lost], (slot[lost] + 1) & ((1 << self.bits) - 1)


def distinct(keys: np.ndarray, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, rest: np.ndarray):
    """Of pre-tokens ``rest``, groups of equal ones: (first of each, all, and the group of each of all)."""
    while len(rest):
        _, first, back = np.unique(keys[rest], return_index=True, return_inverse=True)
        head = rest[first][back]
        ok = ends[rest] - starts[rest] == ends[head] - starts[head]
        ok[ok] = bytetext.same(data, starts[rest[ok]], data, starts[head[ok]], (ends - starts)[rest[ok]])
        yield rest[first], rest[ok], back[ok]
        rest = rest[~ok]


@lru_cache(maxsize=2)
def pieces_of(path: str) -> tuple[Pieces, Known]:
    return Pieces(path), Known()


def _with_spaces(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A space before each text that isn't empty; the mark itself becomes the space it stands for."""
    mark = (data[:-2] == 0xE2) & (data[1:-1] == 0x96) & (data[2:] == 0x81) if len(data) > 2 else np.zeros(0, bool)
    if mark.any():
        at = np.flatnonzero(mark)
        keep = np.ones(len(data), bool)
        keep[at + 1] = keep[at + 2] = False
        data = data.copy()
        data[at] = 0x20
        offsets = np.concatenate([[0], np.cumsum(keep)])[offsets]
        data = data[keep]
    full = np.diff(offsets) > 0
    return np.insert(data, offsets[:-1][full], 0x20), offsets + np.concatenate([[0], np.cumsum(full)])


def count_tokens(model: Pieces, known: Known, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Tokens of each text."""
    data, offsets = _with_spaces(*bytetext.valid(data, offsets))
    n = len(data)
    if n == 0:
        return np.zeros(len(offsets) - 1, np.int64)
    opens = np.zeros(n + 1, bool)
    opens[offsets] = True
    opens[1:n] |= model.cuts[data[:-1].astype(np.uint16) << 8 | data[1:]]
    starts = np.flatnonzero(opens[:n])
    ends = np.append(starts[1:], n)
    keys = bytetext.spans(data, starts, ends)
    values = known.find(keys, data, starts, ends)
    for new, every, group in distinct(keys, data, starts, ends, np.flatnonzero(values < 0)):
        s, e = starts[new], ends[new]
        sizes = e - s
        base = np.concatenate([[0], np.cumsum(sizes)])
        joined = data[np.repeat(s - base[:-1], sizes) + np.arange(base[-1])]
        codes = np.frombuffer(joined.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
        heads = np.concatenate([[0], np.cumsum((joined & 0xC0) != 0x80)])
        codes = np.where(codes == 0x20, ord(MARK), codes)
        counts = model.count(codes, heads[base])
        known.add(keys[new], counts, data, s, e)
        values[every] = counts[group]
    sums = np.concatenate([[0], np.cumsum(values)])
    at = np.searchsorted(starts, offsets)
    return sums[at[1:]] - sums[at[:-1]]


def token_counts(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text", limit: int = LIMIT) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of every row; other columns are not read.

    Null and empty texts have no tokens; repeated rows are counted alike; bytes that are not UTF-8
    count as U+FFFD. path: a sentencepiece BPE
    model with identity normalisation, a dummy prefix and byte fallback, on every executor.
    """

    def run(batches):
        model, known = pieces_of(path)
        for batch in batches:
            data, offsets = bytetext.raw(batch.column(1))
            counts = [count_tokens(model, known, part, at) for _, _, part, at in bytetext.chunks(data, offsets, CHUNK_BYTES)]
            n = np.concatenate([np.zeros(0, np.int64), *counts])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(offsets), pa.int64()), pa.array(n)], ["doc_id", "n_bytes", "n_tokens"])

    kind = docs.schema[doc_id].dataType.simpleString()
    out = lean(docs).select(doc_id, text).mapInArrow(run, f"doc_id {kind}, n_bytes bigint, n_tokens bigint")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def query(spark, sf_dir: str) -> DataFrame:
    from chunkgrid import _tokenizer_assets

    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("piece_bpe_32k.model"))
