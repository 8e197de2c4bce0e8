"""Jaccard join of word n-grams by a MinHash LSH forest with exact verification.

A document's MinHash signature is cut into trees; the values of a tree, in order, are a path, and the
sorted paths of all documents are the tree's prefix trie. Neighbours in that order that share a prefix
are linked with its length, so a prefix that n documents share gives n - 1 links. The join begins with
prefixes of full depth: documents that links join are tentative groups, and pairs in them that share a
prefix are verified on whole sets of n-grams, large groups in tiles. Prefixes are then shortened until
every similarity that was seen is met with the target recall, and those that were not seen yet would
have shown up. A tile returns link counts and a star forest of its links, never the links themselves.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm import bytetext
from chunkgrid.llm.bloom import may_hold
from chunkgrid.llm.components import components, star_links
from chunkgrid.llm.store import cut, join_copies, lean

NGRAM = 5
THRESHOLD = 0.8
#: Trees, values of a path, and bits of a value: a path is two 64-bit numbers.
TREES, DEPTH, BITS = 32, 8, 16
RECALL = 0.99999
#: Similarities are told apart in so many steps above the threshold; one of which no pair was seen has to be met with this chance.
STEPS, EMPTY_RECALL = 20, 0.98
#: A tile's side holds about so many n-grams, and so many documents, at most.
TILE_NGRAMS, TILE_DOCS = 1_000_000, 256
#: Up to so many rows of five numbers are broadcast.
BROADCAST_ROWS = 100_000


def chance(similarity: float, depth: int, trees: int = TREES) -> float:
    """Of a pair to share a prefix in some tree."""
    return 1 - (1 - similarity**depth) ** trees


def prefix_length(threshold: float = THRESHOLD, recall: float = RECALL, trees: int = TREES, depth: int = DEPTH) -> int:
    """The longest shared prefix at which pairs at the threshold meet in some tree with the recall; no join needs shorter ones."""
    for d in range(depth, 0, -1):
        if chance(threshold, d, trees) >= recall:
            return d
    raise ValueError(f"{trees} trees can't meet pairs of similarity {threshold} with a recall of {recall}")


def enough(depth: int, seen: set[int], threshold: float, recall: float, trees: int) -> bool:
    """Whether prefixes of that length will do, after similarities of the steps ``seen`` were found."""
    low = [threshold + k * (1 - threshold) / STEPS for k in range(STEPS)]
    return all(chance(s, depth, trees) >= (recall if k in seen else min(recall, EMPTY_RECALL)) for k, s in enumerate(low))


def ngram_hashes(words: np.ndarray, at: np.ndarray, size: int = NGRAM) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all n-grams, and the n+1 offsets of the texts; a shorter text is one n-gram of all its words."""
    lengths = np.diff(at)
    count = np.where(lengths >= size, lengths - size + 1, (lengths > 0).astype(np.int64))
    base = np.concatenate([[0], np.cumsum(count)])
    out = np.zeros(base[-1], np.uint64)
    full = np.flatnonzero(bytetext.window_starts(at, size))
    own = bytetext.owners(at)
    if len(full):
        out[base[own[full]] + full - at[own[full]]] = bytetext.windows(words, size)[full]
    for t in np.flatnonzero((lengths > 0) & (lengths < size)):
        n = int(lengths[t])
        out[base[t]] = bytetext.windows(words[at[t] : at[t + 1]], n)[0] ^ np.uint64(n)
    return out, base


def _factors(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return rng.integers(0, 1 << 31, n, dtype=np.uint32) * np.uint32(2) + np.uint32(1), rng.integers(0, 1 << 32, n, dtype=np.uint32)


def signatures(grams: np.ndarray, base: np.ndarray, size: int, seed: int = 3) -> np.ndarray:
    """A row of ``size`` MinHash values for each text; a text without n-grams has the largest."""
    a, b = _factors(size, seed)
    low, high = (grams & np.uint64(0xFFFFFFFF)).astype(np.uint32), (grams >> np.uint64(32)).astype(np.uint32)
    out = np.full((len(base) - 1, size), 0xFFFFFFFF, np.uint32)
    for t in range(len(base) - 1):
        for k in range(base[t], base[t + 1], 2048):
            e = min(k + 2048, base[t + 1])
            h = low[k:e, None] * a + (high[k:e, None] ^ b)
            np.minimum(out[t], h.min(0), out=out[t])
    return out


def paths(signature: np.ndarray, trees: int = TREES) -> tuple[np.ndarray, np.ndarray]:
    """For each text and tree, the first and the last four values of its path in 64 bits each."""
    values = (signature & np.uint32((1 << BITS) - 1)).reshape(len(signature), trees, 2, DEPTH // 2).astype(np.uint64)
    both = sum(values[..., i] << np.uint64(64 - BITS * (i + 1)) for i in range(DEPTH // 2))
    return bytetext.signed(np.ascontiguousarray(both[..., 0])), bytetext.signed(np.ascontiguousarray(both[..., 1]))


def shared_values(hi: np.ndarray, lo: np.ndarray) -> np.ndarray:
    """Of each path but the first, how many values it begins with like the one before."""
    out = np.zeros(max(0, len(hi) - 1), np.int64)
    going = np.ones(len(out), bool)
    for half in (hi, lo):
        differ = half[1:] ^ half[:-1]
        for i in range(DEPTH // 2):
            going &= (differ.view(np.uint64) >> np.uint64(64 - BITS * (i + 1))) == 0
            out += going
    return out


def sketches(docs: DataFrame, ngram: int, trees: int) -> DataFrame:
    """(doc_id, node, n_words, hi, lo): node names the sequence of words; copies share it."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            data, offsets = bytetext.raw(batch.column(1))
            for first, end, part, at in bytetext.chunks(data, offsets):
                words, place = bytetext.word_hashes(part, at)
                grams, base = ngram_hashes(words, place, ngram)
                ends = pa.array(np.arange(end - first + 1, dtype=np.int32) * trees)
                halves = [pa.ListArray.from_arrays(ends, pa.array(half.ravel())) for half in paths(signatures(grams, base, trees * DEPTH), trees)]
                node = pa.array(bytetext.signed(bytetext.sequences(words, place)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, end - first), node, pa.array(np.diff(place).astype(np.int64)), *halves], ["doc_id", "node", "n_words", "hi", "lo"])

    return lean(docs).select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, node bigint, n_words bigint, hi array<bigint>, lo array<bigint>")


def _neighbours(least: int, ends: bool):
    """Over sorted (tree, hi, lo, node): links (a, b, depth) of neighbours that share ``least`` values; with ``ends`` also the first and the last row."""
    names = ["a", "b", "depth", "tree", "hi", "lo"]

    def row(held):
        tree, hi, lo, node = (int(c[0]) for c in held)
        return pa.RecordBatch.from_arrays([pa.array([node]), pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.array([tree]), pa.array([hi]), pa.array([lo])], names)

    def run(batches):
        held = None
        for batch in batches:
            if not batch.num_rows:
                continue
            new = [batch.column(i).to_numpy() for i in range(4)]
            if held is None and ends:
                yield row([c[:1] for c in new])
            tree, hi, lo, node = [np.concatenate([h, c]) for h, c in zip(held, new, strict=True)] if held else new
            held = [c[-1:] for c in (tree, hi, lo, node)]
            depth = np.where(tree[1:] == tree[:-1], shared_values(hi, lo), 0)
            at = np.flatnonzero((depth >= least) & (node[1:] != node[:-1]))
            a, b = node[at], node[at + 1]
            none = pa.nulls(len(at), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(np.maximum(a, b)), pa.array(np.minimum(a, b)), pa.array(depth[at]), none, none, none], names)
        if held is not None and ends:
            yield row(held)

    return run


LINKED = "a bigint, b bigint, depth bigint, tree bigint, hi bigint, lo bigint"


def forest_links(nodes: DataFrame, least: int) -> DataFrame:
    """(a, b, depth): nodes next to each other in the sorted trie of some tree, and the longest prefix of
    at least that many values that they share. nodes: node, hi, lo.

    Tries are sorted over all partitions, so that a prefix that very many share spans several of them.
    """
    order = ["tree", "hi", "lo", "node"]
    rows = nodes.select("node", F.posexplode(F.arrays_zip("hi", "lo")).alias("tree", "x")).select(F.col("tree").cast("bigint").alias("tree"), "x.hi", "x.lo", "node")
    met = cut(rows.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(_neighbours(least, True), LINKED), narrow=True)
    # the ends of partitions, two rows of each, stand side by side once more
    ends = met.where("b IS NULL").select("tree", "hi", "lo", F.col("a").alias("node")).coalesce(1).sortWithinPartitions(*order)
    every = met.where("b IS NOT NULL").unionByName(ends.mapInArrow(_neighbours(least, False), LINKED))
    return every.groupBy("a", "b").agg(F.max("depth").alias("depth"))


def overlaps(sets: list[np.ndarray], rows: np.ndarray, columns: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of sets[rows] with sets[columns], as products of 0/1 blocks."""
    sizes = np.array([len(s) for s in sets])
    own = np.repeat(np.arange(len(sets)), sizes)
    _, at, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = count > 1
    number = np.cumsum(shared) - 1
    use = shared[at]
    own, at = own[use], number[at[use]]
    order = np.argsort(at, kind="stable")
    own, at = own[order], at[order]
    out = np.zeros((len(rows), len(columns)), np.float32)
    width = max(64, min(4096, (8 << 20) // max(1, len(sets))))
    for k in range(0, int(shared.sum()), width):
        i, j = np.searchsorted(at, [k, k + width])
        block = np.zeros((len(sets), width), np.float32)
        block[own[i:j], at[i:j] - k] = 1
        out += block[rows] @ block[columns].T
    return out


def verify_tile(nodes: np.ndarray, copies: np.ndarray, side: np.ndarray, sets: list[np.ndarray], threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Rows (a, b, n): a = b with n linked copies, or a star link with n = 0; and the steps of similarity of
    the linked pairs. side: 0 and 1, or 0 only for pairs within."""
    within = not side.any()
    rows, columns = np.flatnonzero(side == 0), np.flatnonzero(side == 0 if within else side == 1)
    none = np.zeros(0, np.int64)
    if not len(rows) or not len(columns) or (within and len(rows) < 2):
        return none, none, none, none
    t = Fraction(threshold).limit_denominator(10_000)
    common = np.rint(overlaps(sets, rows, columns)).astype(np.int64)
    sizes = np.array([len(s) for s in sets], np.int64)
    both = sizes[rows][:, None] + sizes[columns][None, :]
    good = common * (t.numerator + t.denominator) >= t.numerator * both
    if within:
        good = np.triu(good, 1)
    i, j = np.nonzero(good)
    alike = common[i, j] / np.maximum(both[i, j] - common[i, j], 1)
    steps = np.unique(np.clip((alike - threshold) / max(1 - threshold, 1e-9) * STEPS, 0, STEPS - 1).astype(np.int64))
    i, j = rows[i], columns[j]
    n = np.bincount(i, copies[j], len(nodes)) + np.bincount(j, copies[i], len(nodes))
    a, b = star_links(nodes[i], nodes[j])
    some = np.flatnonzero(n)
    return np.concatenate([nodes[some], a]), np.concatenate([nodes[some], b]), np.concatenate([n[some].astype(np.int64), np.zeros(len(a), np.int64)]), steps


FOUND = "a bigint, b bigint, n bigint, step bigint"


def _verify(threshold: float):
    """Over rows sorted by (low, high): node, copies, side, grams. Rows of FOUND; those with a step say that it was seen."""

    def run(batches):
        held: list = []
        now = None

        def out():
            if len(held) < 2:
                return None
            seen, keep = set(), []
            for x in held:  # rows that repeat a document
                if (x[0], x[2]) not in seen:
                    seen.add((x[0], x[2]))
                    keep.append(x)
            a, b, n, steps = verify_tile(np.array([x[0] for x in keep], np.int64), np.array([x[1] for x in keep], np.int64), np.array([x[2] for x in keep]), [x[3] for x in keep], threshold)
            if not len(a):
                return None
            m, k = pa.nulls(len(a), pa.int64()), pa.nulls(len(steps), pa.int64())
            return pa.RecordBatch.from_arrays([pa.concat_arrays([x, y]) for x, y in ((pa.array(a), k), (pa.array(b), k), (pa.array(n), k), (m, pa.array(steps)))], ["a", "b", "n", "step"])

        for batch in batches:
            low, high = (batch.column(i).to_numpy() for i in range(2))
            node, copies, side = (batch.column(i).to_numpy() for i in range(2, 5))
            lists = batch.column(5)
            flat, at = lists.values.to_numpy(), lists.offsets.to_numpy()
            for i in range(len(low)):
                key = (low[i], high[i])
                if key != now:
                    if (x := out()) is not None:
                        yield x
                    held, now = [], key
                held.append((node[i], copies[i], side[i], flat[at[i] : at[i + 1]].copy()))
        if (x := out()) is not None:
            yield x

    return run


def _gram_sets(ngram: int):
    """(doc_id, text, node, ...) to the distinct n-grams of the rows whose words are the node's."""

    def run(batches):
        for batch in batches:
            data, offsets = bytetext.raw(batch.column(1))
            node = batch.column(2).to_numpy()
            for first, end, part, at in bytetext.chunks(data, offsets):
                words, place = bytetext.word_hashes(part, at)
                fits = np.flatnonzero(bytetext.signed(bytetext.sequences(words, place)) == node[first:end])
                grams, base = ngram_hashes(words, place, ngram)
                sets = [np.unique(grams[base[t] : base[t + 1]]) for t in fits]
                ends = np.concatenate([[0], np.cumsum([len(s) for s in sets], dtype=np.int64)]).astype(np.int32)
                flat = bytetext.signed(np.concatenate([np.zeros(0, np.uint64), *sets]))
                picked = batch.slice(first, end - first).take(pa.array(fits))
                yield pa.RecordBatch.from_arrays([picked.column(2), picked.column(3), picked.column(4), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], ["node", "copies", "tiles", "grams"])

    return run


def tiles_of(nodes: DataFrame, links: DataFrame, depth: int) -> DataFrame:
    """(node, low, high, side): the tiles that hold all pairs of nodes that share a prefix of so many values in some tree.

    A group of links that fits a tile is one. The nodes of larger groups are dealt to chunks; two chunks
    have a tile where prefixes have members in both, and those members alone are in it.
    """
    tentative = components(links.where(F.col("depth") >= depth).select("a", "b"))
    tentative = cut(tentative.unionByName(tentative.select(F.col("label").alias("node"), "label").distinct()), narrow=True)
    active = nodes.select("node", "n_words").join(tentative.withColumnRenamed("label", "comp"), "node")
    sizes = active.groupBy("comp").agg(F.greatest(F.ceil(F.sum("n_words") / TILE_NGRAMS), F.ceil(F.count("*") / TILE_DOCS)).alias("chunks"))
    active = active.join(sizes, "comp")
    alone = active.where("chunks <= 1").select("node", F.col("comp").alias("low"), F.col("comp").alias("high"), F.lit(0).alias("side"))
    dealt = active.where("chunks > 1").select("node", F.xxhash64("comp", F.pmod(F.xxhash64("node"), "chunks")).alias("chunk"))
    full = DEPTH // 2
    mask = lambda c, n: F.expr(f"shiftright({c}, {64 - BITS * n})") if n < full else F.col(c)
    rest = mask("x.lo", depth - full) if depth > full else F.lit(0).cast("bigint")
    keys = dealt.join(nodes.select("node", "hi", "lo"), "node").select("node", "chunk", F.posexplode(F.arrays_zip("hi", "lo")).alias("tree", "x"))
    keys = keys.select("node", "chunk", F.xxhash64("tree", mask("x.hi", min(depth, full)), rest).alias("key"))
    others = keys.groupBy("key").agg(F.collect_set("chunk").alias("others"), F.min("node").alias("first"), F.max("node").alias("last")).where("first < last").select("key", "others")
    pairs = keys.join(others, "key").select("node", "chunk", F.explode("others").alias("other")).distinct()
    spread = pairs.select("node", F.least("chunk", "other").alias("low"), F.greatest("chunk", "other").alias("high"), F.when(F.col("chunk") > F.col("other"), 1).otherwise(0).alias("side"))
    return alone.unionByName(spread)


@dataclass
class Joined:
    classes: DataFrame  # doc_id, class_id, n_links
    #: Of each step: the length of prefixes, the chance to meet the least similar pair of which one was seen, and that similarity.
    steps: list[tuple[int, float, float]]


def join(docs: DataFrame, threshold: float = THRESHOLD, ngram: int = NGRAM, trees: int = TREES, recall: float = RECALL) -> Joined:
    """As near_duplicates, with the steps that the prefixes were shortened by."""
    docs = docs.select("doc_id", "text")
    least = prefix_length(threshold, recall, trees)
    sketch = cut(sketches(docs, ngram, trees))
    real = sketch.where("n_words > 0 AND doc_id IS NOT NULL")
    nodes = cut(real.groupBy("node").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("n_words").alias("n_words"), F.first("hi").alias("hi"), F.first("lo").alias("lo")))
    links = cut(forest_links(nodes, least), narrow=True)

    def verified(depth: int) -> DataFrame:
        tiles = tiles_of(nodes, links, depth).groupBy("node").agg(F.collect_list(F.struct("low", "high", "side")).alias("tiles"))
        tiles = cut(nodes.select("node", "rep", "copies").join(tiles, "node"), narrow=True)
        n = tiles.count()
        held = docs
        if n <= BROADCAST_ROWS:
            tiles = F.broadcast(tiles)
        else:
            held = may_hold(docs, "doc_id", tiles.select(F.col("rep").alias("key")), n)
        whole = held.join(tiles, held.doc_id == tiles.rep).select("doc_id", "text", "node", "copies", "tiles")
        kind = "array<struct<low:bigint,high:bigint,side:int>>"
        grams = whole.mapInArrow(_gram_sets(ngram), f"node bigint, copies bigint, tiles {kind}, grams array<bigint>")
        grams = grams.select("node", "copies", "grams", F.explode("tiles").alias("x")).select("x.low", "x.high", "node", "copies", "x.side", "grams")
        dealt = grams.repartition("low", "high").sortWithinPartitions("low", "high")
        return cut(dealt.mapInArrow(_verify(threshold), FOUND), narrow=True)

    depth, steps = DEPTH, []
    while True:
        found = verified(depth)
        seen = {r.step for r in found.where("step IS NOT NULL").select("step").distinct().collect()}
        lowest = threshold + min(seen, default=STEPS) * (1 - threshold) / STEPS
        steps.append((depth, chance(lowest, depth, trees), lowest))
        need = next((d for d in range(depth, least, -1) if enough(d, seen, threshold, recall, trees)), least)
        if need == depth:
            break
        depth = need

    found = found.where("step IS NULL")
    counts = found.where("n > 0").groupBy(F.col("a").alias("node")).agg(F.sum("n").alias("n"))
    labels = components(found.where("n = 0").select("a", "b"))
    reps = nodes.select("node", "rep", "copies")
    named = reps.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    smallest = named.groupBy("label").agg(F.min("rep").alias("class_id"))
    named = named.join(smallest, "label").join(counts, "node", "left").select("node", "copies", "class_id", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"))
    linked = join_copies(real.select("doc_id", "node"), cut(named, narrow=True), "node", "copies", sketch.count()).select("doc_id", "class_id", "n_links")
    alone = sketch.where("n_words = 0 OR doc_id IS NULL").select("doc_id", F.col("doc_id").alias("class_id"), F.lit(0).cast("bigint").alias("n_links"))
    return Joined(linked.unionByName(alone), steps)


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD, ngram: int = NGRAM, trees: int = TREES, recall: float = RECALL) -> DataFrame:
    """(doc_id, class_id, n_links), a row for each row of docs (doc_id, text; other columns are not read).

    n_links counts the other rows whose sets of n-grams have a Jaccard similarity of at least the
    threshold; class_id is the smallest doc_id that links reach. A text of fewer words than an n-gram
    is one n-gram; null texts and texts without words link with nothing, nor do rows without doc_id.
    Rows that repeat a doc_id are documents of their own. Raises where the trees can't reach the recall.
    """
    return join(docs, threshold, ngram, trees, recall).classes


def representatives(docs: DataFrame, classes: DataFrame) -> DataFrame:
    """The rows of docs, all columns, that are their class's smallest id; rows without doc_id stay.

    Of rows that repeat a doc_id and a text one stays.
    """
    kept = classes.where("doc_id = class_id").groupBy("doc_id").agg(F.count("*").alias("rows"))
    kept = cut(kept, narrow=True)
    out = docs.join(kept.select("doc_id"), "doc_id", "left_semi")
    if not kept.where("rows > 1").isEmpty():
        out = out.dropDuplicates(["doc_id", "text"])
    return out.unionByName(docs.where("doc_id IS NULL"))


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))


#: Intersections are at least 4/9 of the sum of both sizes where the similarity is at least 4/5.
SQL = f"""
WITH RECURSIVE words AS (
    SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
), grams AS (
    SELECT DISTINCT doc_id, array_to_string(w[i : i + {NGRAM - 1}], ' ') AS g
    FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {NGRAM - 1}, 1) + 1)) AS i FROM words WHERE len(w) > 0)
), sizes AS (
    SELECT doc_id, count(*) AS n FROM grams GROUP BY doc_id
), shared AS (
    SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL
), pairs AS (
    SELECT a, b FROM shared JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 9 * shared.n >= 4 * (x.n + y.n)
), links AS (
    SELECT a, b FROM pairs UNION ALL SELECT b, a FROM pairs
), reach AS (
    SELECT doc_id AS a, doc_id AS b FROM documents
    UNION
    SELECT reach.a, links.b FROM reach JOIN links ON links.a = reach.b
), least AS (
    SELECT a AS doc_id, min(b) AS class_id FROM reach GROUP BY a
), counts AS (
    SELECT a AS doc_id, count(*) AS n FROM links GROUP BY a
)
SELECT doc_id, class_id, coalesce(n, 0)::BIGINT AS n_links FROM least LEFT JOIN counts USING (doc_id)
"""
