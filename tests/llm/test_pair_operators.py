"""Near-duplicates, passages and the pipeline, against brute force and planted cases."""

import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest

from pyspark.sql import functions as F

from chunkgrid.llm import components, jaccard, passages, store, vectors

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def test_components(spark):
    rnd = random.Random(3)
    edges = [(rnd.randint(0, 300), rnd.randint(0, 300)) for _ in range(180)] + [(k, k + 1) for k in range(1000, 1060)] + [(5, 5), (None, 3), (5000, 5001), (5000, 5001)] + [(9000, 9000 + k) for k in range(200)]
    up = {}

    def top(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        if a is not None:
            lo, hi = sorted((top(a), top(b)))
            up[hi] = lo
    for local in (0, 10**6):
        got = {r.node: r.label for r in components.components(spark.createDataFrame(edges, "a bigint, b bigint").repartition(5), local).collect()}
        assert got == {x: top(x) for x in up if top(x) != x}
    assert components.components(spark.createDataFrame([], "a bigint, b bigint")).isEmpty()


def test_local_labels():
    rng = np.random.default_rng(1)
    for n, m in ((2, 1), (30, 20), (300, 280), (2000, 1900), (2000, 4000)):
        for _ in range(20):
            a, b = rng.integers(0, n, m), rng.integers(0, n, m)
            want = classes(range(n), zip(a.tolist(), b.tolist(), strict=True))
            assert components.local_labels(n, a, b).tolist() == [want[i] for i in range(n)]


def classes(ids, linked, copies=lambda i: 1):
    up = {i: i for i in ids}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in linked:
        lo, hi = sorted((top(a), top(b)))
        up[hi] = lo
    return {i: top(i) for i in ids}


def test_quantised_bounds_lose_nothing():
    rng = np.random.default_rng(5)
    base = rng.normal(size=(40, 16))
    x = vectors.units(np.concatenate([base + rng.normal(size=base.shape) * s for s in (0.0, 0.2, 0.45, 0.5)]))
    i, j = vectors.linked(x, x, True)
    want = {(a, b) for a, b in zip(*np.nonzero(np.triu(x @ x.T >= 0.9, 1)), strict=True)}
    assert set(zip(i.tolist(), j.tolist(), strict=True)) == want
    wide = np.concatenate([base, base[:9] + 0.01]).repeat(200, 1)  # of 3200 dimensions
    w = vectors.units(wide)
    i, j = vectors.linked(w, w, True)
    assert set(zip(i.tolist(), j.tolist(), strict=True)) == {(a, b) for a, b in zip(*np.nonzero(np.triu(w @ w.T >= 0.9, 1)), strict=True)}
    q, s, e = vectors.quantise(x)
    assert np.allclose(np.linalg.norm(x - q * s[:, None], axis=1), e)


@pytest.mark.parametrize("block_rows", [30, 4096])
def test_vectors(spark, block_rows, monkeypatch):
    if block_rows == 30:
        monkeypatch.setattr(store, "HOT_ROWS", 1)
    rng = np.random.default_rng(6)
    base = rng.normal(size=(60, 8))
    x = np.concatenate([base, base[:20] + 0.15 * rng.normal(size=(20, 8)), base[:5], base[:1].repeat(9, 0), 3 * base[5:8]])
    rows = [(i, [float(v) for v in r], 0) for i, r in enumerate(x)]
    odd = [(900, None, 0), (901, [], 0), (902, [0.0] * 8, 0), (903, [float("nan")] * 8, 0), (904, [1.0, None] * 4, 0), (905, [1.0, 2.0], 0), (906, [float("inf")] * 8, 0), (None, rows[0][1], 0)]
    df = spark.createDataFrame(rows + odd, "vec_id bigint, embedding array<float>, kept int")
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in vectors.near_duplicates(df, block_rows=block_rows).collect()}
    u = vectors.units(x.astype(np.float32))
    links = [(int(a), int(b)) for a, b in zip(*np.nonzero(np.triu(u @ u.T >= 0.9, 1)), strict=True)]
    n = Counter(i for p in links for i in p)
    c = classes(range(len(x)), links)
    assert {i: got[i] for i in range(len(x))} == {i: (n[i], c[i], c[i] == i) for i in range(len(x))}
    assert all(got[i] == (0, i, True) for i in range(900, 907)) and got[None] == (0, None, True)
    assert vectors.near_duplicates(df.limit(0)).isEmpty()


def vocabulary(n=3000, seed=0):
    rnd = random.Random(seed)
    return ["".join(rnd.choice("abcdefghijklmnop") for _ in range(rnd.randint(2, 9))) for _ in range(n)]


def edited(words, rate, rnd, vocab):
    return [rnd.choice(vocab) if rnd.random() < rate else w for w in words]


@pytest.fixture(scope="module")
def corpus():
    rnd, vocab = random.Random(8), vocabulary()
    out = [[rnd.choice(vocab) for _ in range(rnd.randint(1, 300))] for _ in range(150)]
    for k in range(120):
        out.append(edited(out[k % 30], rnd.choice([0, 0.005, 0.01, 0.02, 0.03]), rnd, vocab))
    hub = [rnd.choice(vocab) for _ in range(200)]
    out += [edited(hub, 0.012, rnd, vocab) for _ in range(150)]
    texts = [" ".join(w) for w in out] + ["", None, " \n", "a b", "a b", "a  b", "b a", "word", "x " * 3000, "x " * 2999]
    return [(i, t, None, "s", None) for i, t in enumerate(texts)]


def sets_of(rows):
    out = {}
    for i, t, *_ in rows:
        w = WORD.findall(t or "")
        out[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    return out


@pytest.mark.parametrize("tile", [2048, 40])
def test_jaccard_join_equals_brute_force(spark, corpus, tile, monkeypatch):
    monkeypatch.setattr(jaccard, "TILE_DOCS", tile)
    if tile == 40:
        monkeypatch.setattr(store, "HOT_ROWS", 1)
    s = sets_of(corpus)
    links = [(a, b) for a in s for b in s if a < b and s[a] and 9 * len(s[a] & s[b]) >= 4 * (len(s[a]) + len(s[b]))]
    n, c = Counter(i for p in links for i in p), classes(s, links)
    if tile == 40:
        monkeypatch.setattr(jaccard, "BROADCAST_ROWS", 0)
    df = spark.createDataFrame([*corpus, (None, corpus[0][1], None, None, None)], DOCS).repartition(3)
    joined = jaccard.join(df)
    got = {r.doc_id: (r.class_id, r.n_links) for r in joined.classes.collect()}
    assert got.pop(None) == (None, 0)
    assert got == {i: (c[i], n[i]) for i in s}
    assert joined.steps[0][0] == jaccard.DEPTH and joined.steps[-1][1] >= jaccard.RECALL


def test_prefixes_stay_long_where_pairs_are_much_alike(spark):
    rnd, vocab = random.Random(31), vocabulary(seed=9)
    rows = []
    for k in range(40):
        w = [rnd.choice(vocab) for _ in range(300)]
        rows += [(2 * k, " ".join(w)), (2 * k + 1, " ".join([*w[:299], "zz"]))]
    joined = jaccard.join(spark.createDataFrame(rows, "doc_id bigint, text string"))
    assert [d for d, *_ in joined.steps] == [jaccard.DEPTH]
    assert all(r.n_links == 1 and r.class_id == r.doc_id // 2 * 2 for r in joined.classes.collect())
    with pytest.raises(ValueError):
        jaccard.near_duplicates(joined.classes.withColumn("text", F.lit("")), threshold=0.01)


@pytest.mark.parametrize("depth", [3, 4, 5, 8])
def test_sorted_tries_link_all_that_share_a_prefix(spark, depth):
    rng = np.random.default_rng(4)
    sig = rng.integers(0, 2, (90, jaccard.TREES * jaccard.DEPTH)).astype(np.uint32)
    hi, lo = jaccard.paths(sig)
    nodes = spark.createDataFrame([(i, 10, hi[i].tolist(), lo[i].tolist()) for i in range(90)], "node bigint, n_words bigint, hi array<bigint>, lo array<bigint>")
    value = sig.reshape(90, jaccard.TREES, jaccard.DEPTH)
    share = lambda a, b: any((value[a, t, :depth] == value[b, t, :depth]).all() for t in range(jaccard.TREES))
    pairs = {(a, b) for a in range(90) for b in range(a) if share(a, b)}
    links = jaccard.forest_links(nodes.repartition(4), depth)
    got = {(r.a, r.b) for r in links.collect()}
    assert got <= pairs and classes(range(90), got) == classes(range(90), pairs)
    for most in (7, 10**6):
        old, jaccard.TILE_DOCS = jaccard.TILE_DOCS, most
        try:
            held = defaultdict(lambda: (set(), set()))
            for r in jaccard.tiles_of(nodes, links, depth).collect():
                held[r.low, r.high][r.side].add(r.node)
        finally:
            jaccard.TILE_DOCS = old
        met = set()
        for (low, high), (x, y) in held.items():
            met |= {(max(a, b), min(a, b)) for a in x for b in (x if low == high else y) if a != b}
        assert met >= pairs


def test_forest_depth_meets_the_recall():
    d = jaccard.prefix_length()
    assert 1 - (1 - 0.8**d) ** jaccard.TREES >= jaccard.RECALL > 1 - (1 - 0.8 ** (d + 1)) ** jaccard.TREES


def test_representatives(spark, corpus):
    df = spark.createDataFrame([*corpus, corpus[3], (None, "q", None, None, None)], DOCS)
    classes_ = jaccard.near_duplicates(df)
    kept = jaccard.representatives(df, classes_).collect()
    firsts = {r.class_id for r in classes_.collect()}
    assert Counter(r.doc_id for r in kept) == Counter(firsts)
    assert jaccard.near_duplicates(df.limit(0)).isEmpty()


def test_chains_follow_both_orders():
    seg = [(0, 0, 10), (12, 11, 10), (30, 5, 8), (25, 24, 10), (5, 40, 6)]
    best = passages.chain(seg)[0]
    assert best == [0, 1, 3]
    assert sorted(i for p in passages.chain(seg) for i in p) == list(range(5))
    rnd = random.Random(1)
    for _ in range(50):
        seg = [(rnd.randint(0, 60), rnd.randint(0, 60), rnd.randint(3, 9)) for _ in range(12)]
        score = {}
        for i in sorted(range(12), key=lambda i: seg[i][0]):
            x, y, n = seg[i]
            before = [score[j] - passages.GAP_COST * (x - seg[j][0] - seg[j][2] + y - seg[j][1] - seg[j][2]) for j in score if seg[j][0] + seg[j][2] <= x and seg[j][1] + seg[j][2] <= y]
            score[i] = n + max([0, *before])
        path = passages.chain(seg)[0]
        got = sum(seg[i][2] for i in path) - passages.GAP_COST * sum(seg[b][0] - seg[a][0] - seg[a][2] + seg[b][1] - seg[a][1] - seg[a][2] for a, b in zip(path, path[1:], strict=False))
        assert got == pytest.approx(max(score.values()))


def test_seeds_cover_shared_runs():
    rnd, vocab = random.Random(2), vocabulary()
    import pyarrow as pa

    from chunkgrid.llm import bytetext

    run = [rnd.choice(vocab) for _ in range(passages.K + passages.WINDOW - 1)]
    texts = [" ".join([rnd.choice(vocab) for _ in range(rnd.randint(0, 40))] + run + [rnd.choice(vocab) for _ in range(rnd.randint(0, 40))]) for _ in range(60)]
    own, _, h = passages.seeds(*bytetext.word_hashes(*bytetext.raw(pa.array(texts))))
    by = [set(h[own == t].tolist()) for t in range(60)]
    assert set.intersection(*by)
    own, place, _ = passages.seeds(*bytetext.word_hashes(*bytetext.raw(pa.array(["a b " * 500, "", "x"]))))
    assert (own == 0).all() and len(place) < 300


@pytest.fixture(scope="module")
def planted():
    rnd, vocab = random.Random(11), vocabulary(seed=5)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    exact, fuzzy, common = some(60), some(90), some(55)
    rows, want = [], set()
    for i in range(120):
        w = some(rnd.randint(30, 150))
        if i % 10 == 3:
            w[10:10] = exact
        if i % 10 == 6:
            w[5:5] = edited(fuzzy, 0.05, rnd, vocab) if i > 6 else fuzzy
        if i % 2 == 0 and i % 10 != 6:
            w += common
        if (i % 10 == 3 and i > 3) or (i % 10 == 6 and i > 6) or (i % 2 == 0 and i % 10 != 6 and i > 0):
            want.add(i)
        rows.append((i, " ".join(w), "en", "s", None))
    rows += [(200, None, None, None, None), (201, "", None, None, None), (202, "a b " * 300, None, None, None), (203, "a b " * 200, None, None, None), (None, rows[3][1], None, None, None)]
    return rows, want | {203}


def test_passages_are_found_and_clean_documents_left(spark, planted):
    rows, want = planted
    df = spark.createDataFrame(rows, DOCS).withColumnRenamed("lang", "start").repartition(4)
    got = passages.shared_passages(df).collect()
    words = {i: WORD.findall(t or "") for i, t, *_ in rows}
    assert {r.doc_id for r in got} == want
    for r in got:
        assert r.ref_doc_id < r.doc_id and r.end - r.start >= passages.MIN_WORDS
        a, b = words[r.doc_id][r.start : r.end], words[r.ref_doc_id][r.ref_start : r.ref_end]
        assert a and b and r.matched >= passages.IDENTITY * max(len(a), len(b))
    assert passages.shared_passages(df.limit(0)).isEmpty()


def test_passages_are_cut_from_the_text(spark, planted):
    rows, want = planted
    df = spark.createDataFrame(rows, DOCS)
    found = passages.shared_passages(df)
    spans = defaultdict(set)
    for r in found.collect():
        spans[r.doc_id] |= set(range(r.start, r.end))
    out = {r.doc_id: r.text for r in passages.without_passages(df, found).collect()}
    for i, t, *_ in rows:
        left = [w for k, w in enumerate(WORD.findall(t or "")) if k not in spans[i]] if i is not None else WORD.findall(t)
        if not left and spans[i]:
            assert i not in out
        else:
            assert WORD.findall(out[i] or "") == left
            assert spans[i] or out[i] == t


def covered(spark, documents, doc_id):
    """Words of a document that are in its passages."""
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in documents.items()], "doc_id bigint, text string").repartition(3)
    return {k for r in passages.shared_passages(df).where(f"doc_id = {doc_id}").collect() for k in range(r.start, r.end)}


def test_passages_whose_parts_were_seen_before(spark):
    rnd, vocab = random.Random(21), vocabulary(seed=6)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    a, b = some(30), some(30)
    documents = {1: some(20) + a + some(30), 2: some(20) + b + some(30), 3: some(40) + a + b + some(20), 4: some(33) + a + b + some(40)}
    assert covered(spark, documents, 4) >= set(range(33, 93))
    # lines seen one by one, before and between
    documents = {1: a + some(30), 2: b + some(30), 3: a + b, 5: a + some(30), 6: b + some(30), 7: some(11) + a + b + some(40)}
    assert covered(spark, documents, 7) >= set(range(11, 71))


def test_passages_of_repeated_lines(spark):
    rnd, vocab = random.Random(22), vocabulary(seed=7)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    rows, want = {}, {}
    for k, (period, n) in enumerate((p, n) for p in (5, 8, 11, 12, 13, 15, 18, 20, 25, 37, 49, 50, 60) for n in (60, 150)):
        run = (some(period) * n)[:n]
        rows |= {2 * k: some(40) + run + some(30), 2 * k + 1: some(25) + run + some(50)}
        want[2 * k + 1] = set(range(25, 25 + n))
    for period in (7, 15, 30):  # more turns than the other document has
        k, line = len(rows), some(period)
        rows |= {k: some(40) + (line * 60)[:75] + some(30), k + 1: some(25) + (line * 60)[:300] + some(50)}
        want[k + 1] = set(range(35, 315))
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in rows.items()], "doc_id bigint, text string").repartition(3)
    got = defaultdict(set)
    for r in passages.shared_passages(df).collect():
        got[r.doc_id] |= set(range(r.start, r.end))
    assert all(got[i] >= w for i, w in want.items())


def test_passages_with_many_edits(spark):
    rnd, vocab = random.Random(23), vocabulary(seed=8)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    rows, late = {}, defaultdict(set)
    for step in (5, 6, 8, 10):
        for _ in range(20):
            k, run = len(rows), some(100)
            other = [rnd.choice(vocab) if i % step == step - 1 else w for i, w in enumerate(run)]
            rows |= {k: some(40) + run + some(30), k + 1: some(25) + other + some(50)}
            late[step].add(k + 1)
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in rows.items()], "doc_id bigint, text string").repartition(3)
    got = {r.doc_id for r in passages.shared_passages(df).collect()}
    assert all(len(ids & got) >= 19 for ids in late.values()) and got <= set.union(*late.values())


def test_hot_seeds_are_dealt_by_document():
    rng = np.random.default_rng(4)
    n = 20_000
    seed = np.where(rng.random(n) < 0.3, rng.integers(0, 5, n), rng.integers(5, 4000, n)).astype(np.uint64)
    pos, doc = rng.integers(-40, 40, n).astype(np.int32), rng.integers(0, 3000, n)
    key, p, d = passages._salted(seed, pos, doc)
    holders = defaultdict(set)
    for k, i in zip(seed.tolist(), doc.tolist(), strict=True):
        holders[k].add(i)
    hot = {k for k, ids in holders.items() if len(ids) >= passages.HOT_DOCS}
    assert hot >= set(range(5)) and len(hot) < len(holders)
    real = Counter(zip(seed.tolist(), pos.tolist(), doc.tolist(), strict=True))
    sent = Counter(zip(key.tolist(), p.tolist(), d.tolist(), strict=True))
    # a seed that isn't hot keeps its rows; of a hot one the smallest document's stay
    for (k, x, i), m in real.items():
        assert sent[k, x, i] == (m if k not in hot or i == min(holders[k]) else 0)
    others = [(k, i) for k, i in zip(key.tolist(), d.tolist(), strict=True) if k not in holders]
    assert len(others) == sum(m for (k, _, _), m in real.items() if k in hot)
    assert len({k for k, _ in others}) == len(hot)
    for a, b in zip(passages._salted(seed[:10], pos[:10], doc[:10]), (seed[:10], pos[:10], doc[:10]), strict=True):
        assert (a == b).all()
    assert not len(passages._salted(seed[:0], pos[:0], doc[:0])[0])


def shared_runs(documents, n):
    """Of each document the places where a run of n words begins that an earlier document holds, by brute force."""
    seen, out = set(), {}
    for i, w in sorted(documents.items()):
        own = [tuple(w[k : k + n]) for k in range(len(w) - n + 1)]
        out[i] = [k for k, g in enumerate(own) if g in seen]
        seen |= set(own)
    return out


@pytest.mark.parametrize("held", [250_000, 2_000])
def test_passages_against_brute_force(spark, held, monkeypatch):
    # lines of 15 to 40 words that many documents hold, alone and one after another, beside words of their own
    monkeypatch.setattr(passages, "HELD_ROWS", held)
    rnd, vocab = random.Random(31), vocabulary(seed=9)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    lines = [some(rnd.randint(15, 40)) for _ in range(40)]
    documents = {}
    for i in range(600):
        w = some(rnd.randint(5, 60))
        for _ in range(rnd.randint(0, 4)):
            at = rnd.randrange(len(lines))
            w += [x for line in lines[at : at + rnd.randint(1, 3)] for x in line]
            w += some(rnd.randint(0, 40))
        documents[i] = w
    common = some(70)
    for i in range(0, 600, 3):  # a third of all
        documents[i] += common
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in documents.items()], "doc_id bigint, text string").repartition(3)
    found = passages.shared_passages(df).collect()
    got = defaultdict(set)
    for r in found:
        a, b = documents[r.doc_id][r.start : r.end], documents[r.ref_doc_id][r.ref_start : r.ref_end]
        assert r.ref_doc_id < r.doc_id and min(len(a), len(b)) >= 50 * 0.8 and r.matched >= 0.8 * max(len(a), len(b))
        got[r.doc_id] |= set(range(r.start, r.end))
    sure, all_ = shared_runs(documents, 60), shared_runs(documents, 50)
    for i, starts in sure.items():  # of each run of 60 words at least 50 in a row
        bare = np.cumsum([0, *(x not in got[i] for x in range(len(documents[i])))])
        assert all((bare[k + 50 : k + 61] == bare[k : k + 11]).any() for k in starts)
    for runs, n, share in ((sure, 60, 0.999), (all_, 50, 0.98)):
        words = {i: {x for k in starts for x in range(k, k + n)} for i, starts in runs.items()}
        total = sum(map(len, words.values()))
        assert total > 20_000 and sum(len(w & got[i]) for i, w in words.items()) >= share * total


def test_runs_of_min_words_whose_parts_are_common(spark):
    # each part of the run is in many documents, the first and the last of which hold it without the run's ends
    rnd, vocab = random.Random(33), vocabulary(seed=11)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    runs = [some(passages.MIN_WORDS + k % 10) for k in range(12)]
    documents = {}
    for run in runs:
        for _ in range(2):
            for k in range(3):
                for part in (run[: -1 - k], run[1 + k :], run[:30], run[20:]):
                    documents[len(documents)] = some(20) + part + some(20)
            documents[len(documents)] = some(15) + run + some(25)
    want = {i: {x for k in starts for x in range(k, k + 50)} for i, starts in shared_runs(documents, 50).items()}
    assert sum(map(len, want.values())) > 1000
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in documents.items()], "doc_id bigint, text string").repartition(3)
    got = defaultdict(set)
    for r in passages.shared_passages(df).collect():
        got[r.doc_id] |= set(range(r.start, r.end))
    assert all(got[i] >= w for i, w in want.items())


@pytest.mark.parametrize("held", [250_000, 500])
def test_all_words_of_equal_runs_are_found(spark, held, monkeypatch):
    # lines that follow each other in any order, text of short periods, copies, and a passage that most documents hold
    monkeypatch.setattr(passages, "HELD_ROWS", held)
    rnd, vocab = random.Random(34), vocabulary(seed=12)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    lines = [some(rnd.randint(8, 45)) for _ in range(25)] + [some(n) * (60 // n) for n in (1, 2, 3, 7, 11, 13)]
    common, documents = some(52), {}
    for i in range(500):
        w = some(rnd.randint(0, 12))
        for _ in range(rnd.randint(0, 6)):
            w = w + rnd.choice(lines)[rnd.randint(0, 3) :] + some(rnd.choice([0, 0, 3]))
        if i % 5:
            w = w + common + (rnd.choice(lines) if i % 2 else some(5))
        documents[i] = list(documents[rnd.randrange(i)]) if i % 9 == 8 else w
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in documents.items()], "doc_id bigint, text string").repartition(3)
    got = defaultdict(set)
    for r in passages.shared_passages(df).collect():
        a, b = documents[r.doc_id][r.start : r.end], documents[r.ref_doc_id][r.ref_start : r.ref_end]
        assert r.ref_doc_id < r.doc_id and len(a) >= 50 and len(b) >= 40 and (a == b or r.matched < max(len(a), len(b)))
        got[r.doc_id] |= set(range(r.start, r.end))
    want = {i: {x for k in starts for x in range(k, k + 50)} for i, starts in shared_runs(documents, 50).items()}
    assert sum(map(len, want.values())) > 20_000
    assert all(got[i] >= w for i, w in want.items())


@pytest.mark.parametrize("holders", [None, 16])
def test_edited_passages_whose_parts_others_hold(spark, holders):
    rnd, vocab = random.Random(35), vocabulary(seed=13)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    documents, want = {}, []
    parts = lambda run: [some(20) + run[a : a + 25] + some(20) for a in range(0, 80, 10)]
    for _ in range(5):
        run = some(80)
        texts = [*parts(run), some(15) + run + some(15), *parts(run)]
        texts += [some(10) + [w if k % 8 else some(1)[0] for k, w in enumerate(run)] + some(10)]  # every 8th word is another
        for w in texts:
            documents[len(documents)] = w
        want.append((len(documents) - 1, len(documents) - 10))
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in documents.items()], "doc_id bigint, text string").repartition(3)
    got = {(r.doc_id, r.ref_doc_id): r for r in passages.shared_passages(df, holders=holders).collect()}
    assert set(got) == set(want)
    for r in got.values():
        a, b = documents[r.doc_id][r.start : r.end], documents[r.ref_doc_id][r.ref_start : r.ref_end]
        assert r.end - r.start >= 70 and sum(x == y for x, y in zip(a, b, strict=True)) == r.matched >= 0.8 * len(a)


def common_parts(rnd, vocab, times):
    """A run, texts that hold a part of it, and one that holds it with every 8th word another."""
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    run = some(80)
    parts = [some(20) + run[a : a + 25] + some(20) for a in range(0, 80, 10) for _ in range(times)]
    return run, [*parts, some(15) + run + some(15), *parts, some(10) + [w if k % 8 else some(1)[0] for k, w in enumerate(run)] + some(10)]


def test_edited_passages_are_found_however_many_hold_their_parts(spark):
    _, texts = common_parts(random.Random(37), vocabulary(seed=15), 3)
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id bigint, text string").repartition(3)
    last = len(texts) - 1
    assert {k for r in passages.shared_passages(df).collect() if r.doc_id == last for k in range(r.start, r.end)} >= set(range(15, 85))


def test_links_of_every_holder(monkeypatch):
    import pyarrow as pa

    rng = np.random.default_rng(6)
    rows = np.unique(np.stack([rng.integers(0, 60, 3000) ** 2 // 60, rng.integers(0, 90, 3000), rng.integers(0, 50, 3000)], 1), axis=0)
    batches = [pa.RecordBatch.from_arrays([pa.array(c) for c in (part[:, 0], part[:, 2].astype(np.int32), part[:, 1], np.zeros(len(part), np.int64))], ["seed", "pos", "doc", "around"]) for part in np.array_split(rows, 7)]
    monkeypatch.setattr(passages, "EMIT_ROWS", 500)
    got = Counter(row for b in passages._links(50, None)(batches) for row in zip(*(c.to_pylist() for c in b.columns), strict=True))
    want = Counter((d, e, p, q, 0) for s, d, p in rows.tolist() for t, e, q in rows[rows[:, 0] == s].tolist() if e < d)
    assert got == want


def test_places_of_common_seeds_are_not_paired():
    import pyarrow as pa

    # 400 texts share a line and nothing else, but for two with 30 more words in common and a copy
    rnd, vocab = random.Random(39), [f"w{k}" for k in range(100_000)]
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    line, more = some(16), some(30)
    texts = [some(60) + line + some(60) for _ in range(397)]
    texts += [some(20) + line + some(3) + more + some(30), some(25) + line + some(4) + more + some(20), texts[5]]
    batch = pa.RecordBatch.from_arrays([pa.array(range(400), pa.int64()), pa.array([" ".join(w) for w in texts])], ["doc_id", "text"])
    rows = pa.Table.from_batches(passages._seed_rows(50, False)([batch])).sort_by([("seed", "ascending"), ("doc", "ascending"), ("pos", "ascending")])
    links = pa.Table.from_batches(passages._links(50)(rows.to_batches(max_chunksize=700)))
    size = links["size"].to_numpy()
    at = size == passages.PLACE
    seeds_ = set(links["ref"].to_numpy()[at].tolist())
    assert seeds_ and at.sum() == 400 * len(seeds_) and (size == 0).sum() < 200
    places = defaultdict(list)
    for d, s, x in zip(*(links[c].to_numpy()[at].tolist() for c in ("doc", "ref", "pos")), strict=True):
        places[d].append({"pos": x, "seed": s})
    asked = pa.RecordBatch.from_arrays([*batch.columns, pa.array([places[d] for d in range(400)], pa.list_(pa.struct([("pos", pa.int64()), ("seed", pa.int64())])))], ["doc_id", "text", "places"])
    rows = pa.Table.from_batches(passages._places(50)([asked.slice(0, 150), asked.slice(150)])).sort_by([("seed", "ascending"), ("doc", "ascending"), ("pos", "ascending")])
    assert rows.num_rows == at.sum()
    met = pa.Table.from_batches(passages._beside(3)(rows.to_batches(max_chunksize=300))).to_pylist()
    assert {(r["doc"], r["ref"]) for r in met} == {(398, 397)} and len(met) == len(seeds_)
    assert all(texts[r["doc"]][r["pos"] : r["pos"] + 4] == texts[r["ref"]][r["ref_pos"] : r["ref_pos"] + 4] for r in met)


def test_common_seeds_lose_no_passage(spark):
    rnd, vocab = random.Random(40), vocabulary(seed=17)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    lines, texts = [some(rnd.randint(8, 45)) for _ in range(12)], []
    for k in range(6):
        texts += common_parts(rnd, vocab, 1 + k)[1]
    for _ in range(150):
        w = some(10)
        for line in rnd.sample(lines, 3):
            w = w + edited(line, 0.08, rnd, vocab) + some(rnd.choice([0, 2, 20]))
        texts.append(w)
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id bigint, text string").repartition(3)
    got = []
    for common in (3, 10**9):
        words = defaultdict(set)
        for r in passages.shared_passages(df, common=common).collect():
            words[r.doc_id] |= set(range(r.start, r.end))
        got.append(words)
    assert sum(map(len, got[1].values())) > 1000 and got[0] == got[1]


def test_shuffles_go_once_their_rows_are_cut(spark):
    import time

    def kept(df):
        df = store.cut(df.repartition(3, "id"))
        store.release(spark)
        return df

    tracker = spark._jvm.org.apache.spark.SparkEnv.get().mapOutputTracker()
    store.release(spark)
    time.sleep(3)
    before = tracker.shuffleStatuses().size()
    frames = [kept(spark.range(100)) for _ in range(4)]
    store.release(spark)
    time.sleep(3)
    assert tracker.shuffleStatuses().size() <= before + 1 and [df.count() for df in frames] == [100] * 4


def test_pipeline_cuts_edited_passages_whose_parts_others_hold(spark):
    import corpus_pipeline

    rnd, vocab = random.Random(36), vocabulary(seed=14)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    run = some(80)
    parts = [some(20) + run[a : a + 25] + some(20) for a in range(0, 80, 10)]
    texts = [*parts, some(15) + run + some(15), *parts, some(10) + [w if k % 8 else some(1)[0] for k, w in enumerate(run)] + some(10)]
    df = spark.createDataFrame([(i, " ".join(w), "en", "s", 0) for i, w in enumerate(texts)], DOCS).repartition(3)
    out = {r.doc_id: WORD.findall(r.text) for r in corpus_pipeline.repeated_passages_cut(spark, df, None).collect()}
    last = len(texts) - 1
    assert len(out[last]) <= 30 and out[last][:10] == texts[last][:10] and out[last][-10:] == texts[last][-10:]
    assert all(out[i] == texts[i] for i in range(9))


def test_pipeline_cuts_edited_passages_however_many_hold_their_parts(spark):
    import corpus_pipeline

    run, texts = common_parts(random.Random(38), vocabulary(seed=16), 40)
    df = spark.createDataFrame([(i, " ".join(w), "en", "s", 0) for i, w in enumerate(texts)], DOCS).repartition(3)
    out = {r.doc_id: WORD.findall(r.text) for r in corpus_pipeline.repeated_passages_cut(spark, df, None).collect()}
    last = len(texts) - 1
    assert len(out[last]) <= 30 and out[last][:10] == texts[last][:10] and out[last][-10:] == texts[last][-10:]


def test_passages_in_texts_of_megabytes(spark):
    rnd, vocab = random.Random(32), vocabulary(20_000, seed=10)
    some = lambda n: [rnd.choice(vocab) for _ in range(n)]
    long, part = some(400_000), some(80)
    documents = {1: long, 2: some(10) + long[150_000:150_200] + some(10), 3: some(300_000) + part, 4: part + some(5)}
    assert len(" ".join(long)) > 2 << 20
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in documents.items()], "doc_id bigint, text string")
    got = defaultdict(set)
    for r in passages.shared_passages(df).collect():
        got[r.doc_id] |= set(range(r.start, r.end))
    assert set(got) == {2, 4} and got[2] >= set(range(10, 210)) and got[4] >= set(range(80))


def test_jaccard_of_texts_of_megabytes(spark):
    rnd, vocab = random.Random(33), vocabulary(20_000, seed=11)
    long = [rnd.choice(vocab) for _ in range(400_000)]
    rows = [(1, " ".join(long)), (2, " ".join(long[:380_000])), (3, " ".join(long[:200_000])), (4, " ".join(long)), (5, "a b")]
    got = {r.doc_id: (r.class_id, r.n_links) for r in jaccard.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {1: (1, 2), 2: (1, 2), 3: (3, 0), 4: (1, 2), 5: (5, 0)}


def test_pipeline_stages(spark, sf):
    pytest.importorskip("chunkgrid._tokenizer_assets")
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, seen = docs.columns, [docs.count()]
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    for name, stage in p.STAGES[:-1]:
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == columns, name
        seen.append(docs.count())
        if name == "quality_rules":
            assert not [r.doc_id for r in docs.collect() if labels.get(r.doc_id) == 0]
        if name == "jaccard_join":
            s = sets_of([tuple(r) for r in docs.collect()])
            assert not [(a, b) for a in s for b in s if a < b and 9 * len(s[a] & s[b]) >= 4 * (len(s[a]) + len(s[b]))]
    assert seen[1] < seen[0] and seen[2] <= seen[1]
    assert p.run(spark, sf).count() > 0


def test_stages_of_nothing(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for name, stage in p.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns and out.isEmpty(), name
    pytest.importorskip("chunkgrid._tokenizer_assets")
    assert p.STAGES[-1][1](spark, docs, sf).isEmpty()


def test_stages_take_columns_of_any_name(spark, planted):
    odd = ["spans", "_spans", "_doc", "size", "_size", "_id", "_words", "_taken_size", "node", "keys", "comp", "start", "src", "rank", "n_words", "score", "kept"]
    rows = [(*r, *range(len(odd))) for r in planted[0]] + [(*planted[0][5], *range(len(odd)))]
    df = spark.createDataFrame(rows, DOCS + "".join(f", {c} int" for c in odd))
    from chunkgrid.llm import mixing, quality

    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 0)], "doc_id bigint, quality int, toxic int")
    outs = [quality.kept_documents(df, quality.fit_on_documents(df, labels)), jaccard.representatives(df, jaccard.near_duplicates(df)), passages.without_passages(df, passages.shared_passages(df)), mixing.mixed_documents(df, mixing.mix(df, block=16))]
    for out in outs:
        assert out.columns == df.columns and out.count() > 0
        assert {tuple(r[c] for c in odd) for r in out.collect()} == {tuple(range(len(odd)))}
