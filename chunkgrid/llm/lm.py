"""Language-model scores of whole texts by a log-bilinear neural model of words.

The frequent words have vectors of their own, as many as the root of the training tokens allows; the end
of a text has one, and all other words share those of classes by their ending, within which they go by
their smoothed counts. The model of the next symbol given the two before is trained in numpy with
noise-contrastive estimation in a pass over all training texts: each task trains on its own texts from
the same start, and the tasks' parameters are averaged by a tree of small groups. The normalisers of
all contexts come from batched matrix products, so log-probabilities are normalised. Counts of all words
over all training texts are made by Spark: those of a bounded number of frequent words travel to the
executors, all others meet their words in a join.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chunkgrid.llm import bytetext
from chunkgrid.llm.store import cut, lean

#: Fixed values of the contract: the share that is held out.
FOLDS, HELD_OUT = 7, 2

#: Classes of words without vectors.
ENDINGS = 63
#: Words with vectors: half of the root of the training tokens, in powers of two between these.
OWN_LEAST, OWN_MOST = 64, 2048
#: At most so many words' counts are sent to the executors.
HOT_WORDS = 1 << 18
#: The model: length of vectors, tokens of a step, noise words of a step, and pace.
DIM, STEP, NOISE, PACE = 32, 2048, 128, 0.12
#: A task trains on about so many tokens, those of a buffer at a time; where there are fewer in all, several times.
TASK_TOKENS, BUFFER_TOKENS, PASS_TOKENS, MOST_PASSES = 2_000_000, 1 << 18, 6_000_000, 12
#: Parameters that one task averages.
FAN_IN = 32
END_HASH = np.int64(0x7E57ED0E4D)
_PUNCT = np.zeros(256, bool)
_PUNCT[[ord(c) for c in ".,;:!?\"'()[]{}-_*#|%&$<>/"]] = True


def held_out(doc_id: str) -> Column:
    """A null id is not held out."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(FOLDS)) == HELD_OUT, F.lit(False))


def tokens(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Signed hashes of the tokens, their class by ending (-1: end), and the n+1 token offsets; each text ends in END_HASH."""
    data = bytetext.LOWER[data]
    starts, ends, at = bytetext.word_spans(data, offsets)
    h = bytetext.signed(bytetext.spans(data, starts, ends))
    tail = ends.copy()
    for _ in range(3):
        tail -= (tail - 1 > starts) & _PUNCT[data[np.maximum(tail - 1, 0)]] if len(tail) else 0
    if len(tail):
        one, two = data[tail - 1].astype(np.int64), np.where(tail - 2 >= starts, data[np.maximum(tail - 2, 0)], 0).astype(np.int64)
        ending = (one * 131 + two * 31 + (tail < ends) * 17) * 2654435761 % (1 << 32) * ENDINGS >> 32
    else:
        ending = np.zeros(0, np.int64)
    return np.insert(h, at[1:], END_HASH), np.insert(ending, at[1:], -1), at + np.arange(len(at))


def contexts(classes: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols one and two tokens back; before a text stands symbol 0."""
    one = np.append(0, classes[:-1])
    two = np.append([0, 0], classes)[: len(classes)]
    one[at[:-1]] = two[at[:-1]] = 0
    second = at[:-1] + 1
    second = second[second < at[1:]]
    two[second] = 0
    return one, two


def word_totals(train: DataFrame) -> DataFrame:
    """(hash, ending, n) over the column ``text`` of all rows."""

    def run(batches):
        for batch in batches:
            data, offsets = bytetext.raw(batch.column(0))
            hashes, endings, counts = [], [], []
            for _, _, part, at in bytetext.chunks(data, offsets, 4 << 20):
                h, e, _ = tokens(part, at)
                u, first, n = np.unique(h, return_index=True, return_counts=True)
                hashes.append(u)
                endings.append(e[first])
                counts.append(n)
            if not hashes:
                continue
            u, first, back = np.unique(np.concatenate(hashes), return_index=True, return_inverse=True)
            n = np.bincount(back, np.concatenate(counts)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(np.concatenate(endings)[first].astype(np.int32)), pa.array(n)], ["hash", "ending", "n"])

    return train.select("text").mapInArrow(run, "hash bigint, ending int, n bigint").groupBy("hash").agg(F.max("ending").alias("ending"), F.sum("n").alias("n"))


@dataclass
class Vocabulary:
    """Symbols are 0 for the end of a text, 1..own for words, and then the classes."""

    hashes: np.ndarray  # of the hot words, sorted
    counts: np.ndarray
    symbol: np.ndarray  # of a hot word that has its own, else -1
    own: int
    share: np.ndarray  # of each symbol among the training tokens, smoothed
    total: int
    distinct: int
    room: np.ndarray  # log10 of the denominator of each class

    def look_up(self, hashes: np.ndarray) -> np.ndarray:
        """Place of each hash among the hot words, or -1."""
        if not len(self.hashes):
            return np.full(len(hashes), -1)
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, at, -1)


def own_words(total: int) -> int:
    """How many words have vectors, after so many training tokens."""
    return min(OWN_MOST, max(OWN_LEAST, 1 << max(0, int(np.log2(max(1, total)) / 2) - 1)))


def vocabulary(totals: DataFrame, hot: int = HOT_WORDS) -> Vocabulary:
    steps = totals.groupBy(F.floor(F.log2("n") * 16).alias("step")).agg(F.count("*").alias("words"), F.sum("n").alias("n")).collect()
    distinct, total = sum(r.words for r in steps), sum(r.n for r in steps)
    least, have = None, 0
    for r in sorted(steps, key=lambda r: -r.step):
        if have + r.words > hot:
            break
        have, least = have + r.words, r.step
    kept = totals.where(F.floor(F.log2("n") * 16) >= least).toArrow() if least is not None else totals.limit(0).toArrow()
    hashes, counts, endings = (kept[c].to_numpy() for c in ("hash", "n", "ending"))
    order = np.argsort(hashes)
    hashes, counts, endings = hashes[order], counts[order], endings[order]
    ranked = np.lexsort((hashes, -counts))
    ranked = ranked[hashes[ranked] != END_HASH][: own_words(total)]
    own = len(ranked)
    symbol = np.full(len(hashes), -1)
    symbol[ranked] = 1 + np.arange(own)
    symbol[hashes == END_HASH] = 0
    n, v = np.zeros(ENDINGS), np.zeros(ENDINGS)
    for r in totals.where("ending >= 0").groupBy("ending").agg(F.sum("n").alias("n"), F.count("*").alias("v")).collect():
        n[r.ending], v[r.ending] = r.n, r.v
    n -= np.bincount(endings[ranked], counts[ranked], ENDINGS)
    v -= np.bincount(endings[ranked], minlength=ENDINGS)
    of_symbol = np.concatenate([[counts[hashes == END_HASH].sum()], counts[ranked], n]) + 0.5
    return Vocabulary(hashes, counts, symbol, own, of_symbol / of_symbol.sum(), int(total), int(distinct), np.log10(n + v + 1))


def symbols(known: Vocabulary, hashes: np.ndarray, endings: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbol of each token, and place of its word among the hot words, or -1."""
    unique, back = np.unique(hashes, return_inverse=True)
    at = known.look_up(unique)
    own = np.where(at >= 0, known.symbol[at], -1) if len(known.symbol) else np.full(len(at), -1)
    own, at = own[back], at[back]
    return np.where(own >= 0, own, np.where(endings < 0, 0, 1 + known.own + endings)), at


class Model:
    """A log-bilinear model: the score of a symbol is the product of its target vector with a linear map
    of the two context vectors, plus its bias."""

    NAMES = ("r", "q", "b", "one", "two")

    def __init__(self, share: np.ndarray, dim: int = DIM, seed: int = 1):
        rng, n = np.random.default_rng(seed), len(share)
        eye, some = np.eye(dim), lambda *shape: rng.normal(0, 0.1, shape)
        self.share = share
        self.p = {"r": some(n, dim), "q": some(n, dim), "b": np.log(share), "one": eye + 0.1 * some(dim, dim), "two": eye / 2 + 0.1 * some(dim, dim)}
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}
        self.squares = {k: np.full(v.shape, 0.1, np.float32) for k, v in self.p.items()}
        self.edges = np.cumsum(share)

    def _move(self, name: str, gradient: np.ndarray, rows: np.ndarray | None = None) -> None:
        """One step of the adaptive gradient; rows may repeat."""
        p, squares = self.p[name], self.squares[name]
        if rows is None:
            squares += gradient * gradient
            p += PACE * gradient / np.sqrt(squares)
            return
        order = np.argsort(rows, kind="stable")
        rows = rows[order]
        heads = np.flatnonzero(np.append(True, rows[1:] != rows[:-1]))
        sums, at = np.add.reduceat(gradient[order], heads, axis=0), rows[heads]
        squares[at] += sums * sums
        p[at] += PACE * sums / np.sqrt(squares[at])

    def learn(self, two: np.ndarray, one: np.ndarray, nxt: np.ndarray, rng: np.random.Generator, noise: int = NOISE) -> None:
        """A step of noise-contrastive estimation: observed symbols are told from ``noise`` drawn by their shares."""
        p = self.p
        drawn = np.minimum(np.searchsorted(self.edges, rng.random(noise)), len(self.share) - 1)
        log_noise = np.log(noise * self.share).astype(np.float32)
        r1, r2 = p["r"][one], p["r"][two]
        h = r1 @ p["one"] + r2 @ p["two"]
        targets, others = p["q"][nxt], p["q"][drawn]
        good = np.einsum("ij,ij->i", h, targets) + p["b"][nxt] - log_noise[nxt]
        bad = h @ others.T + (p["b"][drawn] - log_noise[drawn])
        up = 1 / (1 + np.exp(np.clip(good, -30, 30)))  # towards observed
        down = -1 / (1 + np.exp(-np.clip(bad, -30, 30)))  # away from noise
        dh = up[:, None] * targets + down @ others
        both = np.concatenate([nxt, drawn])
        self._move("q", np.concatenate([up[:, None] * h, down.T @ h]), both)
        self._move("b", np.concatenate([up, down.sum(0)]), both)
        back1, back2 = dh @ p["one"].T, dh @ p["two"].T
        self._move("one", r1.T @ dh)
        self._move("two", r2.T @ dh)
        self._move("r", np.concatenate([back1, back2]), np.concatenate([one, two]))

    def flat(self) -> np.ndarray:
        return np.concatenate([self.p[k].ravel() for k in self.NAMES])

    def put(self, flat: np.ndarray) -> Model:
        at = 0
        for k in self.NAMES:
            n = self.p[k].size
            self.p[k] = flat[at : at + n].reshape(self.p[k].shape).astype(np.float32)
            at += n
        return self

    def ahead(self) -> tuple[np.ndarray, np.ndarray]:
        """What each symbol adds to the predicted vector, one and two tokens back."""
        return self.p["r"] @ self.p["one"], self.p["r"] @ self.p["two"]

    def normalisers(self, two: np.ndarray) -> np.ndarray:
        """[two, one]: log of the sum of the exponents of all scores."""
        one, behind = self.ahead()
        out = np.empty((len(two), len(one)), np.float32)
        for i, t in enumerate(two):
            scores = (one + behind[t]) @ self.p["q"].T + self.p["b"]
            top = scores.max(1)
            out[i] = top + np.log(np.exp(scores - top[:, None]).sum(1))
        return out


def passes_over(total: int) -> int:
    return int(min(MOST_PASSES, max(1, -(-PASS_TOKENS // max(1, total)))))


def _train(shared, seed: int):
    def run(batches):
        from pyspark import TaskContext

        known: Vocabulary = shared.value
        part = TaskContext.get().partitionId()
        model, rng = Model(known.share), np.random.default_rng((seed, part))
        held, waiting, learnt = [], 0, 0

        def learn():
            two, one, nxt = (np.concatenate(c) for c in zip(*held, strict=True))
            for _ in range(passes_over(known.total)):
                order = rng.permutation(len(nxt))
                for i in range(0, len(order), STEP):
                    at = order[i : i + STEP]
                    model.learn(two[at], one[at], nxt[at], rng)

        for batch in batches:
            data, offsets = bytetext.raw(batch.column(0))
            for _, _, text, at in bytetext.chunks(data, offsets):
                h, e, place = tokens(text, at)
                s, _ = symbols(known, h, e)
                one, two = contexts(s, place)
                held.append((two.astype(np.int32), one.astype(np.int32), s.astype(np.int32)))
                waiting += len(s)
                if waiting >= BUFFER_TOKENS:
                    learn()
                    held, learnt, waiting = [], learnt + waiting, 0
        if waiting:
            learn()
        if learnt + waiting:
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([float(learnt + waiting)]), pa.array([model.flat().tobytes()], pa.binary())], ["part", "weight", "flat"])

    return run


def _average(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
    weight, sums = 0.0, 0.0
    for w, flat in zip(pdf["weight"], pdf["flat"], strict=True):
        weight, sums = weight + w, sums + w * np.frombuffer(flat, np.float32).astype(np.float64)
    return pd.DataFrame({"part": [key[0]], "weight": [weight], "flat": [(sums / weight).astype(np.float32).tobytes()]})


def train_model(train: DataFrame, known: Vocabulary, seed: int = 1) -> Model:
    """The average of what tasks have learnt from all rows; without tokens, the model before training."""
    tasks = max(1, known.total // TASK_TOKENS)
    row = "part bigint, weight double, flat binary"
    # few tokens are read by few tasks; more rows than that stay as they are
    learnt = cut(train.select("text").coalesce(tasks).mapInArrow(_train(train.sparkSession.sparkContext.broadcast(known), seed), row))
    while tasks > 1:
        tasks = -(-tasks // FAN_IN)
        learnt = cut(learnt.groupBy(F.expr(f"part div {FAN_IN}").alias("part")).applyInPandas(_average, row))
    model, found = Model(known.share), learnt.collect()
    return model.put(np.frombuffer(_average((0,), pd.DataFrame([tuple(r) for r in found], columns=["part", "weight", "flat"]))["flat"][0], np.float32)) if found else model


def normalisers(spark, model: Model) -> np.ndarray:
    """[two, one], natural logarithms, a block of rows a task."""
    n, flat, share = len(model.share), model.flat(), model.share
    shared = spark.sparkContext.broadcast((share, flat))

    def run(batches):
        share, flat = shared.value
        own = Model(share).put(flat)
        for batch in batches:
            two = batch.column(0).to_numpy()
            for i in range(0, len(two), 16):
                rows = own.normalisers(two[i : i + 16])
                yield pa.RecordBatch.from_arrays([pa.array(two[i : i + 16]), pa.array([r.tobytes() for r in rows], pa.binary())], ["two", "row"])

    found = spark.range(0, n, 1, max(1, min(n // 16, 4 * spark.sparkContext.defaultParallelism))).mapInArrow(run, "two bigint, row binary").toArrow()
    out = np.empty((n, n), np.float32)
    for two, row in zip(found["two"].to_pylist(), found["row"], strict=True):
        out[two] = np.frombuffer(row.as_buffer(), np.float32)
    return out


SCORED = "row bigint, doc_id {kind}, held_out boolean, n_tokens bigint, n_known bigint, base double, score double, hash bigint, tf bigint"


def scores(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row of docs.

    Texts are learnt from and scored whole; a null text is one end token, and rows that repeat an id
    are texts of their own. Other columns are not read. Without training texts every word is
    unknown. Words are told apart by 64-bit hashes.
    """
    spark, kind = docs.sparkSession, docs.schema[doc_id].dataType.simpleString()
    docs = lean(docs).select(F.col(doc_id).alias("doc_id"), held_out(doc_id).alias("held_out"), F.col(text).alias("text"))
    train = docs.where("NOT held_out")
    totals = cut(word_totals(train))
    known = vocabulary(totals)
    model = train_model(train, known)
    one_back, two_back = model.ahead()
    shared = spark.sparkContext.broadcast((known, one_back, two_back, model.p["q"], model.p["b"], normalisers(spark, model)))
    room = float(np.log10(known.total + known.distinct + 1))

    def run(batches):
        from pyspark import TaskContext

        known, one_back, two_back, target, bias, log_sum = shared.value
        row = TaskContext.get().partitionId() << 40
        hot_log = np.log10(known.counts + 1.0)
        for batch in batches:
            data, offsets = bytetext.raw(batch.column(2))
            for first, end, part, at in bytetext.chunks(data, offsets):
                n = end - first
                h, e, place = tokens(part, at)
                own = bytetext.owners(place)
                s, hot = symbols(known, h, e)
                one, two = contexts(s, place)
                log = np.einsum("ij,ij->i", one_back[one] + two_back[two], target[s]) + bias[s] - log_sum[two, one]
                score = np.bincount(own, log / np.log(10), n)
                found = hot >= 0
                gain = np.zeros(len(h))
                gain[found] = hot_log[hot[found]]
                base = np.bincount(own, gain, n) - np.diff(place) * room
                tail = np.flatnonzero(s > known.own)
                score += np.bincount(own[tail], gain[tail] - known.room[e[tail]], n)
                rows = row + np.arange(n)
                row += n
                doc = [pa.array(rows), batch.column(0).slice(first, n), batch.column(1).slice(first, n), pa.array(np.diff(place)), pa.array(np.bincount(own[found], minlength=n).astype(np.int64)), pa.array(base), pa.array(score), pa.array(bytetext.signed(bytetext.mix(rows.astype(np.uint64)))), pa.array(np.zeros(n, np.int64))]
                yield pa.RecordBatch.from_arrays(doc, names)
                # words that are not hot ask for their counts
                u, back = np.unique(h[~found], return_inverse=True)
                if not len(u):
                    continue
                key, tf = np.unique(own[~found] * len(u) + back, return_counts=True)
                m = len(key)
                none = pa.nulls(m, pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(rows[key // len(u)]), pa.nulls(m, batch.column(0).type), pa.nulls(m, pa.bool_()), none, none, pa.nulls(m, pa.float64()), pa.nulls(m, pa.float64()), pa.array(u[key % len(u)]), pa.array(tf.astype(np.int64))], names)

    schema = SCORED.format(kind=kind)
    names = [c.split()[0] for c in schema.split(", ")]
    asked = docs.select("doc_id", "held_out", "text").mapInArrow(run, schema)
    met = asked.join(totals.select("hash", F.col("n").alias("c")), "hash", "left").withColumn("c", F.coalesce("c", F.lit(0)))
    gain = F.col("tf") * F.log10(F.col("c") + 1)
    out = met.groupBy("row").agg(
        F.max("doc_id").alias("doc_id"), F.max("held_out").alias("held_out"), F.max("n_tokens").alias("n_tokens"),
        (F.sum(F.coalesce("n_known", F.lit(0)) + F.when(F.col("c") > 0, F.col("tf")).otherwise(0))).alias("n_known"),
        (F.sum(F.coalesce("base", F.lit(0.0)) + gain)).alias("base_score"), (F.sum(F.coalesce("score", F.lit(0.0)) + gain)).alias("score"),
    )
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(known.total).cast("bigint").alias("train_tokens"), "base_score", "score")


def query(spark, sf_dir: str) -> DataFrame:
    return scores(spark.read.parquet(f"{sf_dir}/documents.parquet"))
