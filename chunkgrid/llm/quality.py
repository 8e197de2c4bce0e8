"""Quality rules: statistics of whole texts, hard rules, and gradient-boosted trees over the statistics.

The trees are grown in numpy on histograms, with monotonic constraints on chosen features, and
flattened into node arrays, so that scoring a batch is a few gathers a level and no Python by row.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm import bytetext
from chunkgrid.llm.store import lean

#: The symbols that are counted, and the hard rules.
SYMBOLS = "#*$%&|<>"
MIN_WORDS = 50
MAX_REPEATED_PERCENT = 50
WINDOW = 3

#: The trees are fitted on at most so many labelled documents: those with the smallest hash of their id.
SAMPLE_ROWS = 20_000
#: Documents are kept at this chance of good quality or more; low, since clean documents are to stay.
KEEP_AT = 0.3

COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
SHAPES = ["n_upper", "n_digits", "n_marks", "n_lines", "n_bytes", "n_distinct", "n_same_as_last"]

#: Feature and direction: -1 means that more of it never raises the score, 0 that it is free.
FEATURES = {
    "log_words": 0, "mean_word": 0, "symbols_a_word": -1, "dup_lines_share": -1, "repeat_share": -1, "upper_share": 0,
    "digit_share": 0, "marks_a_word": 0, "words_a_line": 0, "distinct_share": 0, "same_as_last_share": -1,
}


def _table(chars: str) -> np.ndarray:
    out = np.zeros(256, bool)
    out[[ord(c) for c in chars]] = True
    return out


_SYMBOL = _table(SYMBOLS)
_UPPER = _table("ABCDEFGHIJKLMNOPQRSTUVWXYZ")
_DIGIT = _table("0123456789")
_MARK = _table(".,;:!?\"'()[]{}-_/\\")


def _per_text(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    sums = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return sums[offsets[1:]] - sums[offsets[:-1]]


def _repeats(keys: np.ndarray, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which elements have an equal one in their text, and which have an earlier one."""
    if not len(keys):
        return np.zeros(0, bool), np.zeros(0, bool)
    both = bytetext.mix(keys ^ (own.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15))
    order = np.argsort(both, kind="stable")
    ranked = both[order]
    same = ranked[1:] == ranked[:-1]
    later = np.concatenate([[False], same])
    any_ = later | np.concatenate([same, [False]])
    out_any, out_later = np.empty_like(any_), np.empty_like(later)
    out_any[order], out_later[order] = any_, later
    return out_any, out_later


def text_statistics(data: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """COUNTS and SHAPES of each text."""
    n = len(offsets) - 1
    starts, ends, at = bytetext.word_spans(data, offsets)
    words = bytetext.spans(data, starts, ends)
    own = bytetext.owners(at)
    inside = ~bytetext.BLANK[data]
    out = {"n_words": np.diff(at), "word_chars": _per_text(inside & ((data & 0xC0) != 0x80), offsets)}
    out["n_symbols"] = _per_text(_SYMBOL[data], offsets)

    # a line runs from after a break, or a text's start, to the next break, or the text's end
    breaks = np.flatnonzero(data == 0x0A)
    line_starts = np.sort(np.concatenate([offsets[:-1], breaks + 1]))
    line_ends = np.sort(np.concatenate([offsets[1:], breaks]))
    line_own = np.sort(np.concatenate([np.arange(n), np.searchsorted(offsets, breaks, "right") - 1]))
    has_word = np.searchsorted(starts, line_ends) > np.searchsorted(starts, line_starts)
    line_starts, line_ends, line_own = line_starts[has_word], line_ends[has_word], line_own[has_word]
    later = _repeats(bytetext.spans(data, line_starts, line_ends), line_own)[1]
    out["n_dup_lines"] = np.bincount(line_own[later], minlength=n)
    out["n_lines"] = np.bincount(line_own, minlength=n)

    covered = np.zeros(len(words), bool)
    inner = np.flatnonzero(bytetext.window_starts(at, WINDOW))
    again = inner[_repeats(bytetext.windows(words, WINDOW)[inner], own[inner])[0]]
    for i in range(WINDOW):
        covered[again + i] = True
    out["n_repeat_words"] = np.bincount(own[covered], minlength=n)
    first = ~_repeats(words, own)[1]
    out["n_distinct"] = np.bincount(own[first], minlength=n)
    twin = np.flatnonzero(words[1:] == words[:-1]) + 1 if len(words) > 1 else np.zeros(0, np.int64)
    out["n_same_as_last"] = np.bincount(own[twin[own[twin] == own[twin - 1]]], minlength=n)
    for name, table in (("n_upper", _UPPER), ("n_digits", _DIGIT), ("n_marks", _MARK)):
        out[name] = _per_text(table[data], offsets)
    out["n_bytes"] = np.diff(offsets)
    return out


def statistics(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id with COUNTS and SHAPES of every whole text; a null text has none of anything."""
    names = COUNTS + SHAPES

    def run(batches):
        for batch in batches:
            data, offsets = bytetext.raw(batch.column(1))
            parts = [text_statistics(part, at) for _, _, part, at in bytetext.chunks(data, offsets)]
            columns = [np.concatenate([np.zeros(0, np.int64), *[p[c] for p in parts]]).astype(np.int64) for c in names]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c) for c in columns]], ["doc_id", *names])

    kind = docs.schema[doc_id].dataType.simpleString()
    return lean(docs).select(doc_id, text).mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{c} bigint" for c in names))


def features(s: dict[str, np.ndarray]) -> np.ndarray:
    """A row of FEATURES for each text."""
    f = {k: np.asarray(v, np.float64) for k, v in s.items()}
    words = np.maximum(f["n_words"], 1)
    columns = {
        "log_words": np.log1p(f["n_words"]), "mean_word": f["word_chars"] / words, "symbols_a_word": f["n_symbols"] / words,
        "dup_lines_share": f["n_dup_lines"] / np.maximum(f["n_lines"], 1), "repeat_share": f["n_repeat_words"] / words,
        "upper_share": f["n_upper"] / np.maximum(f["word_chars"], 1), "digit_share": f["n_digits"] / np.maximum(f["word_chars"], 1),
        "marks_a_word": f["n_marks"] / words, "words_a_line": f["n_words"] / np.maximum(f["n_lines"], 1),
        "distinct_share": f["n_distinct"] / words, "same_as_last_share": f["n_same_as_last"] / words,
    }
    return np.stack([columns[k] for k in FEATURES], 1)


@dataclass
class Trees:
    """Node arrays, a row a tree: a node's children stand at 2i+1 and 2i+2; leaves send both ways to themselves."""

    feature: np.ndarray
    cut: np.ndarray
    value: np.ndarray
    leaf: np.ndarray
    base: float
    depth: int

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for feature, cut_, value, leaf in zip(self.feature, self.cut, self.value, self.leaf, strict=True):
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                down = 2 * at + 1 + (x[rows, feature[at]] > cut_[at])
                at = np.where(leaf[at], at, down)
            out += value[at]
        return out

    def chance(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.margin(x)))


def fit(x: np.ndarray, y: np.ndarray, signs: list[int], trees: int = 60, depth: int = 4, rate: float = 0.2, bins: int = 64, shrink: float = 1.0, least: int = 5) -> Trees:
    """Boosted trees for the chance that y is 1. signs: a feature's direction, 0 for none.

    With no rows, or one class only, no tree is grown and every score is the share of ones.
    """
    n, k = x.shape
    share = (y.sum() + 0.5) / (n + 1)
    base = float(np.log(share / (1 - share)))
    nodes = 2 ** (depth + 1) - 1
    shape = (0 if n == 0 or y.min() == y.max() else trees, nodes)
    out = Trees(np.zeros(shape, np.int64), np.zeros(shape), np.zeros(shape), np.ones(shape, bool), base, depth)
    if not shape[0]:
        return out
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(k)]
    binned = np.stack([np.searchsorted(edges[j], x[:, j], "left") for j in range(k)], 1)  # x <= edges[b] iff bin <= b
    margin = np.full(n, base)
    for t in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = y - p, np.maximum(p * (1 - p), 1e-9)
        at = np.zeros(n, np.int64)
        low, high = np.full(nodes, -np.inf), np.full(nodes, np.inf)
        for node in range(nodes):
            rows = np.flatnonzero(at == node)
            if not len(rows):
                continue
            G, H = g[rows].sum(), h[rows].sum()
            out.value[t, node] = rate * np.clip(G / (H + shrink), low[node], high[node])
            if 2 * node + 2 >= nodes or len(rows) < 2 * least:
                continue
            best = (1e-6, None)
            for j in range(k):
                if not len(edges[j]):
                    continue
                b = binned[rows, j]
                size = len(edges[j]) + 1
                gl, hl, nl = (np.cumsum(np.bincount(b, w, size))[:-1] for w in (g[rows], h[rows], None))
                vl, vr = (np.clip(a / (c + shrink), low[node], high[node]) for a, c in ((gl, hl), (G - gl, H - hl)))
                gain = gl * vl - (hl + shrink) * vl**2 / 2 + (G - gl) * vr - (H - hl + shrink) * vr**2 / 2 - (G * G / (H + shrink)) / 2
                gain[(nl < least) | (len(rows) - nl < least)] = -1
                if signs[j]:
                    gain[(vr - vl) * signs[j] < 0] = -1
                i = int(gain.argmax())
                if gain[i] > best[0]:
                    best = (gain[i], (j, i, vl[i], vr[i]))
            if best[1] is None:
                continue
            j, i, vl, vr = best[1]
            out.leaf[t, node], out.feature[t, node], out.cut[t, node] = False, j, edges[j][i]
            left, right, middle = 2 * node + 1, 2 * node + 2, (vl + vr) / 2
            low[[left, right]], high[[left, right]] = low[node], high[node]
            if signs[j] < 0:
                low[left], high[right] = middle, middle
            elif signs[j] > 0:
                high[left], low[right] = middle, middle
            at[rows] = np.where(binned[rows, j] <= i, left, right)
        margin += out.value[t][at]
    return out


def sample_of(labels: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """(doc_id, quality) of the labelled documents with the ``rows`` smallest hashes."""
    known = labels.where("doc_id IS NOT NULL AND quality IS NOT NULL").select("doc_id", F.col("quality").cast("int").alias("quality"))
    return known.orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(rows)


def fit_on_labels(stats: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Trees:
    """Trees for label ``quality``, fitted on a bounded sample of the labelled documents."""
    found = stats.join(F.broadcast(sample_of(labels, rows)), "doc_id").toPandas().sort_values("doc_id", kind="stable")
    x = features({c: found[c].to_numpy() for c in COUNTS + SHAPES})
    return fit(x, (found["quality"].to_numpy() > 0).astype(np.float64), list(FEATURES.values()))


def judge(stats: DataFrame, trees: Trees, keep_at: float = KEEP_AT) -> DataFrame:
    """stats with base_failed, score and kept."""
    shared = stats.sparkSession.sparkContext.broadcast(trees)

    def run(batches):
        for batch in batches:
            s = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in COUNTS + SHAPES}
            yield batch.append_column("score", pa.array(shared.value.chance(features(s)), pa.float64()))

    kind = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in stats.schema)
    scored = stats.mapInArrow(run, f"{kind}, score double")
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEATED_PERCENT * F.col("n_words"))
    return scored.withColumn("base_failed", failed).withColumn("kept", ~failed & (F.col("score") >= keep_at))


def quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """A row for each row of docs (doc_id, text; other columns are not read).

    Null and empty texts have no words and fail the base rule; repeated rows are judged alike;
    without labels every score is the prior, one half.
    """
    return judge(statistics(docs), fit_on_documents(docs, labels))


def fit_on_documents(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Trees:
    """As fit_on_labels, with statistics made of the sampled documents only."""
    ids = sample_of(labels, rows).select("doc_id").distinct()
    return fit_on_labels(statistics(docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id", "left_semi")), labels, rows)


def kept_documents(docs: DataFrame, trees: Trees, keep_at: float = KEEP_AT) -> DataFrame:
    """The rows of docs, all columns, whose text passes the rules; nothing is shuffled."""
    shared = docs.sparkSession.sparkContext.broadcast(trees)

    def run(batches):
        for batch in batches:
            data, offsets = bytetext.raw(batch.column("text"))
            masks = [np.zeros(0, bool)]
            for _, _, part, at in bytetext.chunks(data, offsets):
                s = text_statistics(part, at)
                failed = (s["n_words"] < MIN_WORDS) | (100 * s["n_repeat_words"] > MAX_REPEATED_PERCENT * s["n_words"])
                masks.append(~failed & (shared.value.chance(features(s)) >= keep_at))
            yield batch.filter(pa.array(np.concatenate(masks)))

    return lean(docs).mapInArrow(run, docs.schema)


def query(spark, sf_dir: str) -> DataFrame:
    out = quality(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return out.select("doc_id", *COUNTS, "base_failed", "kept", "score")
