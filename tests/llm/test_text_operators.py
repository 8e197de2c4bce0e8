"""Operators on single texts and on packing and mixing, against brute force and edge cases."""

import random
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from chunkgrid.llm import bytetext, lm, mixing, packing, quality, queries, tokens, url_rules, warc

WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD = ["", None, " ", "\n\n", "a", "\x85 b\xa0c", "é" * 3, "x " * 3000, "w" * 70000, "a b\na b\na b", "same same same same", "<|endoftext|> </s> ▁", "同 じ　x"]
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def texts(n=300, seed=1):
    rnd = random.Random(seed)
    return ODD + ["".join(rnd.choice("ab é\n\t|#,. " + "the in") for _ in range(rnd.randint(0, 120))) for _ in range(n)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, None, random.Random(i).choice(["s1", "s2", None]), None) for i, t in enumerate(texts())]
    rows += [rows[20], (None, "no id here", None, "s1", None)]
    return spark.createDataFrame(rows, DOCS).withColumnRenamed("lang", "kept").repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_words_are_those_of_the_pattern():
    data, offsets = bytetext.raw(pa.array(texts()))
    for size in (7, 500, 1 << 20):
        got = []
        for _, _, part, at in bytetext.chunks(data, offsets, size):
            starts, ends, place = bytetext.word_spans(part, at)
            got += [[part[starts[i] : ends[i]].tobytes().decode() for i in range(place[t], place[t + 1])] for t in range(len(place) - 1)]
        assert got == [WORD.findall(t or "") for t in texts()]


def test_equal_words_have_equal_hashes_anywhere():
    data, offsets = bytetext.raw(pa.array(["ab cd", "cd  ab", "xab ab"]))
    h, at = bytetext.word_hashes(data, offsets)
    assert h[0] == h[3] == h[5] and h[1] == h[2] and len(set(h.tolist())) == 3 and at.tolist() == [0, 2, 4, 6]


def alike(words="ab"):
    """Texts in the pattern of Thue and Morse and with its two signs exchanged, which sums over powers can't tell apart."""
    a, b = words
    return [f"{'' if len(a) == 1 else ' '}".join((a, b)[(i.bit_count() + turned) % 2] for i in range(n)) for n in (512, 1024, 2048, 4096) for turned in (0, 1)]


def test_hashes_tell_patterns_apart():
    data, offsets = bytetext.raw(pa.array(alike() + alike(("foo", "bar"))))
    h, at = bytetext.word_hashes(data, offsets)
    assert len(set(h.tolist())) == 8 + 2 and len(set(bytetext.sequences(h, at).tolist())) == 16
    rnd = random.Random(3)
    some = ["".join(rnd.choice("ab") for _ in range(rnd.randint(1, 40))) for _ in range(3000)]
    data, offsets = bytetext.raw(pa.array(some))
    h, _ = bytetext.word_hashes(data, offsets)
    assert len(set(h.tolist())) == len(set(some))
    order = np.random.default_rng(0).permutation(len(some))
    got = bytetext.same(data, offsets[:-1], data, offsets[:-1][order], np.minimum(np.diff(offsets), np.diff(offsets)[order]))
    n = np.minimum(np.diff(offsets), np.diff(offsets)[order])
    assert got.tolist() == [a[:k] == some[b][:k] for a, b, k in zip(some, order, n.tolist(), strict=True)]
    for size in (1, 2, 3, 5, 50):
        runs = bytetext.runs(h, size)
        assert len(runs) == len(h) - size + 1 and runs[7] == bytetext.runs(h[7 : 7 + size], size)[0]


def test_queries_tell_patterns_apart(spark, piece_path):
    from tokenizers import Tokenizer

    from chunkgrid.llm import jaccard, passages

    texts = [t for t in alike()] + [" ".join([t] * 3) + "\n" + t for t in alike()] + alike(("foo", "bar")) + [alike()[2] + "\n" + alike()[3]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").coalesce(1)
    from chunkgrid import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=piece_path)
    assert {r.doc_id: r.n_tokens for r in tokens.token_counts(df, piece_path).collect()} == {i: len(sp.encode(t)) for i, t in enumerate(texts)}
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    assert check_pieces(packing.pack(df, path).collect(), {i: [*t.encode(x, add_special_tokens=False).ids, 0] for i, x in enumerate(texts)}) == 0
    assert {r.doc_id: tuple(r)[1:] for r in quality.statistics(df).select("doc_id", *quality.COUNTS).collect()} == {i: counts_of(x) for i, x in enumerate(texts)}
    assert all(r.n_links == 0 for r in jaccard.near_duplicates(df.where("doc_id < 8")).collect())
    assert passages.shared_passages(df.where("doc_id < 8")).isEmpty()
    known = {w for i, x in enumerate(texts) if zlib.crc32(str(i).encode()) % 7 != 2 for w in WORD.findall(x)}
    assert {r.doc_id: r.n_known for r in lm.scores(df).collect()} == {i: 1 + sum(w in known for w in WORD.findall(x)) for i, x in enumerate(texts)}


def test_equal_hashes_dont_mix_up_tokens(piece_path, monkeypatch):
    from chunkgrid import _tokenizer_assets
    import sentencepiece
    from tokenizers import Tokenizer

    monkeypatch.setattr(bytetext, "spans", lambda data, starts, ends: np.full(len(starts), 77, np.uint64))
    batch = ["the cat sat on the mat " * 3, "mat cat the on", "zz " * 5, "a" * 300 + " b"]
    sp = sentencepiece.SentencePieceProcessor(model_file=piece_path)
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t, encoder = Tokenizer.from_file(path), packing.Encoder(path)
    model, known = tokens.Pieces(piece_path), tokens.Known(50)
    data, offsets = bytetext.raw(pa.array(batch))
    for _ in range(2):
        assert tokens.count_tokens(model, known, data, offsets).tolist() == [len(x) for x in sp.encode(batch)]
        ids, at = encoder.encode(data, offsets)
        assert [ids[at[i] : at[i + 1]].tolist() for i in range(4)] == [t.encode(x, add_special_tokens=False).ids for x in batch]


def test_bytes_that_are_no_text(piece_path):
    from chunkgrid import _tokenizer_assets

    data, offsets = np.frombuffer(b"a\x80b" + "é".encode() + b"\xc3", np.uint8), np.array([0, 3, 6])
    model = tokens.Pieces(piece_path)
    want = bytetext.raw(pa.array(["a\ufffdb", "é\ufffd"]))
    assert tokens.count_tokens(model, tokens.Known(50), data, offsets).tolist() == tokens.count_tokens(model, tokens.Known(50), *want).tolist()
    one, two = (packing.Encoder(_tokenizer_assets.path("byte_bpe_50k.json")) for _ in range(2))
    assert one.encode(data, offsets)[0].tolist() == two.encode(*want)[0].tolist()


def counts_of(t):
    t = t or ""
    w, seen, dup, at = WORD.findall(t), set(), 0, defaultdict(list)
    for line in t.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    for i in range(len(w) - 2):
        at[tuple(w[i : i + 3])].append(i)
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), dup, len({i + k for v in at.values() if len(v) > 1 for i in v for k in range(3)})


def test_quality_statistics(docs):
    got = sorted(tuple(r) for r in quality.statistics(docs).select("doc_id", *quality.COUNTS).where("doc_id IS NOT NULL").collect())
    want = sorted((r.doc_id, *counts_of(r.text)) for r in docs.collect() if r.doc_id is not None)
    assert got == want


def test_trees_are_monotone_and_flattened():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(3000, 3))
    y = ((x[:, 0] - x[:, 1] + 0.3 * rng.normal(size=3000)) > 0).astype(float)
    t = quality.fit(x, y, [0, -1, 0])
    assert ((t.chance(x) > 0.5) == y).mean() > 0.9
    base = np.repeat(rng.normal(size=(50, 3)), 40, 0)
    base[:, 1] = np.tile(np.linspace(-3, 3, 40), 50)
    assert (np.diff(t.chance(base).reshape(50, 40), axis=1) <= 1e-12).all()

    def walk(row, i):
        at = 0
        while not t.leaf[i, at]:
            at = 2 * at + 1 + (row[t.feature[i, at]] > t.cut[i, at])
        return t.value[i, at]

    want = [t.base + sum(walk(r, i) for i in range(len(t.leaf))) for r in x[:20]]
    assert np.allclose(t.margin(x[:20]), want)
    assert quality.fit(np.zeros((0, 3)), np.zeros(0), [0, 0, 0]).chance(x[:2]).tolist() == [0.5, 0.5]


def test_quality_on_held_out_labels(spark, sf01):
    docs, labels = spark.read.parquet(f"{sf01}/documents.parquet"), spark.read.parquet(f"{sf01}/labels.parquet")
    first, rest = labels.where("doc_id % 2 = 0"), labels.where("doc_id % 2 = 1")
    got = quality.quality(docs, first).join(rest.select("doc_id", "quality"), "doc_id").toPandas()
    good = got[got.quality == 1]
    assert (good.score >= quality.KEEP_AT).mean() > 0.97 and (got[got.quality == 0].kept).mean() < 0.1


def test_quality_edges(docs, empty, spark):
    labels = spark.createDataFrame([(3, None, 1), (None, 1, 0)], "doc_id bigint, quality int, toxic int")
    assert quality.quality(docs, labels).count() == docs.count()
    assert quality.quality(empty, labels).isEmpty()
    trees = quality.fit_on_documents(docs, labels)
    kept = quality.kept_documents(docs, trees)
    assert kept.columns == docs.columns
    assert kept.count() == quality.quality(docs, labels).where("kept").count()


@pytest.fixture(scope="module")
def piece_path():
    return pytest.importorskip("chunkgrid._tokenizer_assets").path("piece_bpe_32k.model")


def test_token_counts_equal_the_library(docs, empty, piece_path):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=piece_path)
    got = Counter(map(tuple, tokens.token_counts(docs, piece_path).collect()))
    want = Counter((r.doc_id, len((r.text or "").encode()), n := len(sp.encode(r.text or "")), n > 4096) for r in docs.collect())
    assert got == want
    assert tokens.token_counts(empty, piece_path).isEmpty()


def test_pieces_of_random_text(piece_path):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=piece_path)
    rnd, chars = random.Random(4), "ab  \n\t\r;)é▁ｱ😀\x85\xa0<s>0x.,ing()=#{}"
    batch = ["".join(rnd.choice(chars) for _ in range(rnd.randint(0, 60))) for _ in range(3000)] + ["a" * 3000, " " * 77 + "x", "ab" * 999]
    model, known = tokens.Pieces(piece_path), tokens.Known(50)
    batch += alike() + [alike()[0]]
    data, offsets = bytetext.raw(pa.array(batch))
    got = np.concatenate([tokens.count_tokens(model, known, p, a) for _, _, p, a in bytetext.chunks(data, offsets, 5000)])
    assert got.tolist() == [len(x) for x in sp.encode(batch)]


def check_pieces(rows, ids_of):
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        by_seq[r.sequence_id].append(r)
    for doc, parts in by_doc.items():
        at, ids = 0, ids_of[doc]
        for r in sorted(parts, key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(np.array(ids[at : at + r.length], "<u4").tobytes())
            at += r.length
        assert at == len(ids)
    padding = 0
    for parts in by_seq.values():
        at = 0
        for r in sorted(parts, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 1024
        padding += 0 if at & (at - 1) == 0 else 1024 - at
    assert set(by_doc) == set(ids_of)
    return padding


def test_packing_holds_every_id_once(spark, docs, empty):
    from tokenizers import Tokenizer

    path = pytest.importorskip("chunkgrid._tokenizer_assets").path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    some = docs.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"])
    ids = {r.doc_id: [*t.encode(r.text or "", add_special_tokens=False).ids, 0] for r in some.collect()}
    assert check_pieces(packing.pack(some, path).collect(), ids) == 0
    assert packing.pack(empty, path).isEmpty()
    assert packing.pack(docs, path).where("doc_id IS NULL").count() > 0


def test_packer_tiers_and_groups():
    rng = np.random.default_rng(2)
    p = packing.Packer(0, window=64, pool=8, group=4)
    rows, ids = [], {}
    for i in range(400):
        own = rng.integers(0, 9, int(rng.choice([3, 8, 12, 30, 60, 190]) + rng.integers(0, 6))).astype(np.uint32)
        ids[i] = own.tolist()
        p.add((i, len(own)), own)
        if p.full():
            rows += p.settle()
    rows += p.settle(last=True)
    assert sum(r[2] for r in rows) == sum(map(len, ids.values()))
    sizes, group, length, longest = Counter(), {}, {}, Counter()
    for r in rows:
        sizes[r[5]] += r[2]
        group[r[5]], length[r[5]] = r[8], r[7]
        longest[r[5]] = max(longest[r[5]], r[2])
    assert sizes == length
    kinds = Counter(length.values())
    assert all(kinds[t] > 5 for t in packing.tiers_of(64)) and sum(n for t, n in kinds.items() if t not in packing.tiers_of(64)) <= 6
    # a window of a tier holds a piece that no shorter tier holds, but for what ends a partition
    assert sum(longest[w] <= n // 2 for w, n in length.items() if n > 8) <= 8
    held = defaultdict(set)
    for w, g in group.items():
        held[g].add(length[w])
    assert all(len(x) == 1 for x in held.values())
    tokens_of = Counter()
    for w, g in group.items():
        tokens_of[g] += length[w]
    assert max(tokens_of.values()) <= 4 * 64
    assert [packing.tier_of(n, 64) for n in (1, 8, 9, 33, 64, 65)] == [8, 8, 16, 64, 64, 64]


def test_step_groups_cost_alike():
    rng = np.random.default_rng(3)
    p = packing.Packer(0, window=64, pool=10**6, group=4)
    for i in range(3000):
        n = int(rng.integers(2, 64))
        p.add((i, n), np.zeros(n, np.uint32))
    cost, length = Counter(), {}
    for r in p.settle():
        cost[r[8]] += r[2] ** 2
        length[r[8]] = r[7]
    for t in packing.tiers_of(64):
        own = [c for g, c in cost.items() if length[g] == t]
        if len(own) > 3:
            assert max(own) <= 1.3 * np.median(own)


def test_targets_stop_at_caps_and_share_the_rest():
    got = mixing.targets([100, 100, 100])
    assert got == pytest.approx([200, 166.6666667, 83.3333333])
    assert mixing.targets([]) == [] and mixing.targets([0, 0]) == [0, 0]
    for sizes in ([5, 1, 1000], [1, 2, 3, 4, 5, 6, 7], [10, 0, 10]):
        t = mixing.targets(sizes)
        assert sum(t) == pytest.approx(1.5 * sum(sizes)) and all(a <= 2 * b + 1e-9 for a, b in zip(t, sizes, strict=True))


@pytest.mark.parametrize("block", [1, 7, 1024])
def test_mix_takes_the_targets(docs, block):
    m = mixing.mix(docs, block=block)
    got = mixing.taken(m).collect()
    assert len(got) == docs.count()
    assert Counter((r.doc_id, r.size) for r in got) == Counter((r.doc_id, len(WORD.findall(r.text or ""))) for r in docs.collect())
    by = defaultdict(list)
    for r in got:
        assert 0 <= r.taken <= 2 * r.size
        by[r.source_size, r.target].append(r)
    for (size, target), rows in by.items():
        assert sum(r.size for r in rows) == size and abs(sum(r.taken for r in rows) - target) <= 1
    assert sorted(map(str, mixing.taken(mixing.mix(docs, block=block)).collect())) == sorted(map(str, got))
    slots = m.schedule.groupBy("src").count().collect()
    assert sum(r["count"] for r in slots) == m.schedule.count()


def test_mixed_documents_hold_the_words_taken(spark):
    rows = [(i, " ".join(f"w{i}_{k}" for k in range(5 + i % 7)), "en", f"s{i % 3}", 1) for i in range(60)]
    docs = spark.createDataFrame(rows, DOCS)
    m = mixing.mix(docs, block=4)
    out = mixing.mixed_documents(docs, m).collect()
    words = Counter(w for r in out for w in WORD.findall(r.text))
    want = {r.doc_id: r.taken for r in mixing.taken(m).collect()}
    have = Counter()
    for w, n in words.items():
        have[int(w[1:].split("_")[0])] += n
    assert {k: have[k] for k in want} == want
    assert all(r.n_chars == len(r.text) for r in out)
    # rows stand in the order of the schedule
    first = {(r.doc_id, r.epoch): r.slot for r in m.pieces.groupBy("doc_id", "epoch").min("slot").withColumnRenamed("min(slot)", "slot").collect()}
    turns, slots = Counter(), []
    for r in out:
        slots.append(first[r.doc_id, turns[r.doc_id]])
        turns[r.doc_id] += 1
    assert slots == sorted(slots)
    firsts = {r.doc_id: r.first_slot for r in mixing.taken(m).collect()}
    assert firsts == {i: min((s for (d, _), s in first.items() if d == i), default=None) for i in range(60)}


def test_mixed_rows_that_share_an_id_keep_their_texts(spark):
    rows = [(None if i % 3 == 0 else 7 if i % 3 == 1 else i, " ".join(f"w{i}_{k}" for k in range(6)), "en", f"s{i % 2}", 1) for i in range(60)]
    rows += [rows[0], rows[1], (None, None, "en", "s0", 1), (None, "", None, "s0", 1)]
    docs = spark.createDataFrame(rows, DOCS).repartition(3)
    m = mixing.mix(docs, block=4)
    out = mixing.mixed_documents(docs, m).collect()
    source = {t: s for _, t, _, s, _ in rows if t}
    ids = {t: i for i, t, *_ in rows if t}
    have = Counter()
    for r in out:
        whole = next(t for t in source if t.startswith(r.text.split("_")[0] + "_"))
        assert whole.startswith(r.text) and (r.source, r.doc_id) == (source[whole], ids[whole])
        have[r.source] += len(WORD.findall(r.text))
    want = Counter()
    for r in m.pieces.join(m.documents.select("src", "source").distinct(), "src").collect():
        want[r.source] += r.last - r.first
    assert have == want
    # s1 is taken once at most; s0 more than once and so whole
    assert {r.text for r in out if r.source == "s0"} >= {t for t, s in source.items() if s == "s0"}


def test_mix_of_nothing(empty):
    assert mixing.taken(mixing.mix(empty)).isEmpty()


URLS = ["http://a.net/x", "HTTPS://WWW.Example.NET/en/p?q", "x://example.net/en", "http://example.com/de/1#x", "http://notexample.com/de/1", "http://b.org/fr/", "http://org/fr/z", "http://b.org/FR/", "no scheme", None, "", "://", "http://", "http://net", "http://net/", "http://x.y.example.com/de/", "http://a.net?x/", "a://b://c.net/", "http://example.net/en/\nx", "http://.net/"]


def brute_url(url, rules):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        raw = re.match(r"[^/?#]*", rest).group()
        host, path = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in raw), re.match(r"[^?#]*", rest[len(raw) :]).group()
    fits = [(len(h + p), h + p, a) for h, p, a in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fits, default=None)
    return host, path, best and best[1], best[2] if best else "allow"


def test_url_rules(spark, monkeypatch):
    pages = spark.createDataFrame([(i, u, "old") for i, u in enumerate(URLS + URLS)], "page_id bigint, url string, rule string")
    rules = spark.createDataFrame([*url_rules.CONTRACT_RULES, (None, "/", "block"), ("", "/", "block")], "host string, path string, action string")
    want = sorted((i, *brute_url(u, url_rules.CONTRACT_RULES)) for i, u in enumerate(URLS + URLS))
    for most in (url_rules.BROADCAST_KEYS, 0):
        monkeypatch.setattr(url_rules, "BROADCAST_KEYS", most)
        got = url_rules.judge(pages, rules).select("page_id", "host", "path", "rule", "verdict")
        assert sorted(map(tuple, got.collect())) == want
    assert url_rules.judge(pages, rules.limit(0)).where("verdict = 'allow' AND rule IS NULL").count() == len(want)
    assert url_rules.judge(pages.limit(0), rules).isEmpty()
    plan = url_rules.judge(pages, rules)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Cartesian" not in plan


def test_url_plan_does_not_grow_with_the_list(spark):
    rnd = random.Random(5)
    some = [("".join(rnd.choice("ab.") for _ in range(rnd.randint(1, 6))), "/" + "x" * k, rnd.choice(["block", "allow"])) for k in range(300) for _ in range(2)]
    some = [r for r in some if r[0]]
    urls = [f"http://{rnd.choice('ab')}.{rnd.choice(some)[0]}/{'x' * rnd.randint(0, 310)}" for _ in range(300)]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")
    both = {}
    for h, p, a in some:
        both[h, p] = max(a, both.get((h, p), ""))
    plan = lambda rules: url_rules.judge(pages, rules)._jdf.queryExecution().optimizedPlan().toString().count("\n")
    rules = spark.createDataFrame(some, "host string, path string, action string")
    got = {r.page_id: (r.rule, r.verdict) for r in url_rules.judge(pages, rules).collect()}
    for i, u in enumerate(urls):
        host, path, _, _ = brute_url(u, [])
        fits = [(len(h + p), a, h + p) for (h, p), a in both.items() if (host == h or host.endswith("." + h)) and path.startswith(p)]
        best = max(fits, default=(0, "allow", None))
        assert got[i] == (best[2], best[1]), u
    assert plan(rules) == plan(rules.limit(1)) or abs(plan(rules) - plan(spark.createDataFrame(some[:3], rules.schema))) == 0


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_queries_equal_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df, want = queries.queries()[name](spark, sf), con.sql(queries.oracle_sql()[name])
    order = [want.columns.index(c) for c in df.columns]
    assert sorted(map(tuple, df.collect()), key=str) == sorted((tuple(r[i] for i in order) for r in want.fetchall()), key=str)


def test_warc_round_trip(spark, tmp_path):
    rows = [(1, "u", "a"), (2, "u", "a"), (3, None, None), (4, "x y\r\nz", ""), (0, "z", "b\r\n\r\nc"), (9, "z", "é" * 100_000), (5, "z", "a"), (5, "z", "a"), (None, "n", "a"), (7, "q", "\0\x01")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").repartition(3)
    path = str(tmp_path / "w")
    warc.write(pages, path)
    (tmp_path / "w" / "lost.warc.gz").write_bytes(b"left by a lost task")
    got = warc.read(spark, path)
    kinds = Counter((r.record_id, r.type, r.refers_to) for r in got.collect())
    assert kinds["<urn:page:2>", "revisit", "<urn:page:1>"] == 1 and kinds["<urn:page:5>", "revisit", "<urn:page:1>"] == 2 and kinds["<urn:page:null>", "revisit", "<urn:page:1>"] == 1
    assert kinds["<urn:page:4>", "revisit", "<urn:page:3>"] == 1 and sum(kinds.values()) == len(rows)
    payloads = {r.record_id: bytes(r.payload).decode() for r in got.where("type = 'response'").collect()}
    assert payloads == {"<urn:page:0>": "b\r\n\r\nc", "<urn:page:1>": "a", "<urn:page:3>": "", "<urn:page:9>": "é" * 100_000, "<urn:page:7>": "\0\x01"}
    narrow = warc.read(spark, path, ["record_id", "type"]).where("type = 'revisit'")
    assert narrow.count() == 5 and "payload" not in narrow._jdf.queryExecution().executedPlan().toString()
    big = warc.records(pages, min_bytes=2).where("type = 'revisit'")
    assert big.isEmpty()


def test_warc_appends_and_overwrites(spark, tmp_path, monkeypatch):
    row = lambda i, t: spark.createDataFrame([(i, "u", t)], "page_id bigint, url string, html string")
    path = str(tmp_path / "w")
    ids = lambda: sorted(r.record_id for r in warc.read(spark, path, ["record_id"]).collect())
    warc.write(row(1, "a"), path)
    warc.write(row(2, "b"), path)
    assert ids() == ["<urn:page:1>", "<urn:page:2>"]
    monkeypatch.setattr(warc, "BROADCAST_DIGESTS", -1)
    warc.write(row(3, "c").union(row(4, "c")), path, mode="overwrite")
    assert ids() == ["<urn:page:3>", "<urn:page:4>"] and {r.type for r in warc.read(spark, path).collect()} == {"response", "revisit"}
    warc.write(row(5, "d"), path)
    assert ids() == ["<urn:page:3>", "<urn:page:4>", "<urn:page:5>"]
    held = {n for m in warc._manifests(*warc._fs(path)).values() for n, _ in m["files"]}
    assert {p.name for p in (tmp_path / "w").glob("*.warc.gz")} == held
    warc.write(row(1, "a").limit(0), str(tmp_path / "none"))
    assert warc.read(spark, str(tmp_path / "none")).isEmpty()


def test_warc_reads_plain_and_foreign_members(spark, tmp_path):
    import gzip

    one, two = warc.record({"record_id": "<a>", "type": "response", "payload": b"x" * 9000}), warc.record({"record_id": "<b>", "type": "revisit"})
    (tmp_path / "a.warc").write_bytes(one + two)
    (tmp_path / "b.warc.gz").write_bytes(gzip.compress(one) + gzip.compress(two))
    (tmp_path / "c.warc.gz").write_bytes(warc.member(one) + gzip.compress(two))
    got = Counter((r.record_id, None if r.payload is None else len(r.payload)) for r in warc.read(spark, str(tmp_path)).collect())
    assert got == {("<a>", 9000): 3, ("<b>", None): 3}
    assert warc.read(spark, str(tmp_path), ["record_id"]).count() == 6


def test_lm_counts_and_base(spark, docs, empty):
    import math

    out = lm.scores(docs).toPandas()
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    rows = [(r.doc_id, r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 7 == 2, [*WORD.findall((r.text or "").translate(low)), None]) for r in docs.collect()]
    c = Counter(w for _, held, ws in rows if not held for w in ws)
    n, v = sum(c.values()), len(c)
    want = sorted((-1 if i is None else i, held, len(ws), sum(c[w] > 0 for w in ws), round(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in ws), 6)) for i, held, ws in rows)
    got = sorted((int(r.doc_id) if r.doc_id == r.doc_id else -1, r.held_out, r.n_tokens, r.n_known, round(r.base_score, 6)) for r in out.itertuples())
    assert got == want and set(out.train_tokens) == {n}
    assert np.isfinite(out.score).all() and (out.score <= 0).all()
    assert lm.scores(empty).isEmpty()


def test_lm_tail_words_meet_their_counts(spark, docs, monkeypatch):
    whole = lm.scores(docs).toPandas().sort_values(["doc_id", "n_tokens"])
    monkeypatch.setattr(lm.vocabulary, "__defaults__", (40,))
    few = lm.scores(docs).toPandas().sort_values(["doc_id", "n_tokens"])
    assert np.allclose(whole.base_score, few.base_score) and (whole.n_known.to_numpy() == few.n_known.to_numpy()).all()


def test_lm_learns_contexts_and_is_normalised():
    rng = np.random.default_rng(0)
    n = 40
    share = np.full(n, 1 / n)
    model = lm.Model(share)
    two, one = rng.integers(0, n, 60_000), rng.integers(0, n, 60_000)
    nxt = np.where(rng.random(60_000) < 0.8, (one * 7 + 3) % n, rng.integers(0, n, 60_000))  # mostly given by the last symbol
    for i in range(0, len(nxt), 500):
        at = slice(i, i + 500)
        model.learn(two[at], one[at], nxt[at], rng, 32)
    log_sum = model.normalisers(np.arange(n))
    ahead, behind = model.ahead()
    scores = (ahead[None] + behind[:, None]) @ model.p["q"].T + model.p["b"] - log_sum[..., None]
    assert np.allclose(np.exp(scores).sum(-1), 1, atol=1e-4)
    assert np.mean([np.exp(scores[t, o, (o * 7 + 3) % n]) for t in range(n) for o in range(n)]) > 0.5
    assert np.array_equal(lm.Model(share).put(model.flat()).flat(), model.flat())


def test_lm_parameters_are_averaged_by_tokens(spark):
    rows = [(i, float(w), np.full(5, v, np.float32).tobytes()) for i, (w, v) in enumerate([(1, 1.0), (3, 2.0), (6, 10.0)])]
    out = spark.createDataFrame(rows, "part bigint, weight double, flat binary").groupBy(F.lit(0).cast("bigint").alias("part")).applyInPandas(lm._average, "part bigint, weight double, flat binary").first()
    assert out.weight == 10 and np.allclose(np.frombuffer(out.flat, np.float32), (1 + 6 + 60) / 10)


def test_lm_vocabulary_grows_with_the_corpus():
    sizes = [lm.own_words(10**k) for k in range(12)]
    assert sizes == sorted(sizes) and sizes[0] == lm.OWN_LEAST and sizes[-1] == lm.OWN_MOST and len(set(sizes)) > 4
    assert lm.passes_over(10**9) == 1 and lm.passes_over(0) == lm.MOST_PASSES


def test_lm_beats_the_base_on_held_out_texts(spark, sf01, monkeypatch):
    monkeypatch.setattr(lm, "TASK_TOKENS", 60_000)  # several tasks, which are averaged
    out = lm.scores(spark.read.parquet(f"{sf01}/documents.parquet").repartition(4)).toPandas()
    held = out[out.held_out]
    assert held.score.sum() > held.base_score.sum() + 0.08 * held.n_tokens.sum()
