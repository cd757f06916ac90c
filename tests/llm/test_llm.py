"""Training-data operators: brute force, round trips, held-out accuracy and defined edge cases."""

import collections
import hashlib
import math
import random
import re
import tracemalloc
import types
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from nbr_rank.llm import ctw, decontam, html_text, imatch, pii, simhash_bk, spm, suffix_dedup, toxicity, warc

SF = "/root/testdata/sf0.001"
LONG = "alpha beta gamma delta " * 3000


@pytest.fixture(scope="module")
def messy(spark):
    """Null and empty texts, a null id, repeated rows, a long text, and columns that clash with inner names."""
    rows = [(1, "One two three four five six seven"), (2, None), (3, ""), (4, " \n\t "), (None, "no id here at all"), (5, "same text of a row here"), (5, "same text of a row here"), (6, LONG), (7, "ünïcödé 日本語 🎉 one two")]
    d = spark.createDataFrame([(i, t, "x", 1, 2, 3) for i, t in rows], "doc_id long, text string, node string, key long, rid int, chunk int")
    return d.withColumn("word", F.lit("w")).withColumn("fp", F.lit(0))


@pytest.fixture(scope="module")
def nothing(messy):
    return messy.limit(0)


def test_pii_base_equals_plain_patterns():
    pats = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]

    def brute(s):
        out = []
        for k, p in enumerate(pats):
            for m in re.finditer(p, s):
                g = re.sub("[^0-9]", "", m.group())
                ok = k == 0 or (k == 1 and all(int(x) <= 255 for x in m.group().split("."))) or (k == 2 and 16 <= len(g) <= 19 and pii.luhn(g)) or (k == 3 and 8 <= len(g) <= 15)
                if ok:
                    out.append((k, *m.span()))
        return out

    rng = random.Random(3)
    for _ in range(4000):
        s = "".join(rng.choice(["a", "b.", "@", "@x.y", "+", "1", "22", ".", "-", " ", "(", ")", "4111111111111111", "10.0.0.1", "_", "é"]) for _ in range(rng.randint(0, 25)))
        assert pii.base_spans(s) == brute(s), s


@pytest.fixture(scope="module")
def pii_weights():
    rng = random.Random(11)
    some = lambda n: "".join(rng.choice("0123456789") for _ in range(n))

    def card():
        while not pii.luhn(d := "4" + some(15)):
            pass
        return d

    return pii.fit([f"call +1 ({some(3)}) 555-{some(4)} now, {card()} or ab{i}@mail.example.com at 10.0.{i}.7, version {i}.0 of 2024, password={'%018x' % rng.getrandbits(72)} end" for i in range(120)])


def test_pii_skip_factors_decide(pii_weights):
    """Badly written copies are found through the clear one they resemble: without the skip factors they are lost."""
    texts = [
        "call +1 (269) 555-3296 today or 2695553296 later, order 4085551234",
        "card 4111111111111111 was misread 4111111111111911 once",
        "password=7602ad27cf5550de1c then 7602ad27cf5550de1c again",
        "only 2695553296 here",
        "+1 (578) 555-6437 4918187128635271 end",
    ]
    found = lambda w: [[t[s:e] for _, s, e in a] for t, a in zip(texts, pii.find_spans(texts, w)[1], strict=True)]
    full = found(pii_weights)
    assert full == [["+1 (269) 555-3296", "2695553296"], ["4111111111111111", "4111111111111911"], ["7602ad27cf5550de1c"] * 2, [], ["4918187128635271", "+1 (578) 555-6437"]]
    cut = found(pii_weights | {"skip": 0 * pii_weights["skip"]})
    assert [len(x) for x in cut] == [1, 1, 1, 0, 2]


def test_pii_long_and_dense_texts(pii_weights):
    for t in ("1" * 200_000, "@" * 100_000, "a" * 200_000 + "1", "a1" * 100_000, "x" * 50_000 + "@" + "y" * 50_000, "+1 " * 30_000, "9.9" * 30_000, "1 2 " * 20_000):
        base, every = pii.find_spans([t], pii_weights)
        assert set(base[0]) <= set(every[0])


def test_pii_query_row_against_brute_force(spark, messy, nothing, pii_weights):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r["doc_id"]: r for r in pii.op2_pii_skip_chain(spark, SF).collect()}
    for r in docs.collect():
        base = pii.base_spans(r["text"] or "")
        got = rows[r["doc_id"]]
        assert [got[c] for c in ("n_email", "n_ip", "n_card", "n_phone")] == [sum(k == i for k, *_ in base) for i in range(4)]
        assert got["base_sha256"] == hashlib.sha256(pii.render(base).encode()).hexdigest()
        assert set(filter(None, pii.render(base).split(","))) <= set(got["spans"].split(","))
    assert pii.redact("a b@c.de f", [(0, 2, 8)]) == "a <email> f"
    assert pii.detect(messy, pii_weights).count() == messy.count() and pii.detect(nothing, pii.train(nothing)).count() == 0
    assert pii.redacted(messy, pii_weights).columns == messy.columns


def test_simhash_forest_and_components(spark, messy, nothing):
    rng = np.random.default_rng(0)
    base = rng.integers(0, 2**63, 60, dtype=np.uint64)
    fps = {int(b) ^ sum(1 << int(k) for k in set(rng.integers(0, 64, rng.integers(0, 6)).tolist())) for b in base for _ in range(12)}
    fps = np.array(sorted(fps), np.uint64)
    forest = simhash_bk.Forest(fps, np.zeros(len(fps), np.int64))
    got = {p for q, v in forest.near(fps, forest.root, 3) for p in zip(q.tolist(), v.tolist(), strict=True)}
    dist = np.bitwise_count(fps[:, None] ^ fps[None])
    assert got == set(zip(*[x.tolist() for x in np.nonzero(dist <= 3)], strict=True))
    want = list(range(len(fps)))
    for _ in range(len(fps)):
        new = [min(want[j] for j in np.flatnonzero(dist[i] <= 3)) for i in range(len(fps))]
        if new == want:
            break
        want = new
    nodes = spark.createDataFrame([(i, int(f.view(np.int64))) for i, f in enumerate(fps)], "node long, fp long")
    for slice_rows in (20_000, 6):  # the second crowds shards, so that they are dealt again and sliced
        comp = {r["node"]: r["component"] for r in simhash_bk.components(simhash_bk.links(nodes, slice_rows=slice_rows)).collect()}
        assert [comp.get(i, i) for i in range(len(fps))] == want
    out = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash_bk.near_duplicates(messy).collect()}
    assert out[2] == out[3] == out[4] == ("0" * 16, 2) and out[5][1] == 5
    assert simhash_bk.near_duplicates(nothing).count() == 0 and simhash_bk.representatives(messy).where("doc_id in (3, 4)").count() == 0


def test_decontamination(spark, messy, nothing):
    item = "the quick brown fox jumps over the lazy dog while seven wizards brew a strange potion near the old river bank today"
    items = spark.createDataFrame([(1, item), (2, "tiny item"), (3, None), (4, item)], "item_id long, text string")
    docs = spark.createDataFrame(
        [(1, "start " + item.upper() + " end"), (2, "start " + item.replace("today", "tonight") + " more words follow here"), (3, " ".join(item.split()[:12])), (4, "nothing of this kind"), (5, None), (6, "a TINY, item indeed")], "doc_id long, text string"
    )
    got = {(r["doc_id"], r["item_id"]): r["similarity"] for r in decontam.leaks(docs, items).collect()}
    assert got.keys() == {(1, 1), (1, 4), (2, 1), (2, 4), (6, 2)} and got[1, 1] == 1.0 and 0.8 <= got[2, 1] < 1
    assert {r["doc_id"] for r in decontam.clean(docs, items).collect()} == {3, 4, 5}
    assert decontam.leaks(nothing, items).count() == 0 and decontam.leaks(docs, items.limit(0)).count() == 0
    assert decontam.leaks(messy, items).count() == 0


def whole_tree(key, n, depth, top):
    """log10 chances of all events, the tree in one piece."""
    p, above = ctw.tree(key, n, depth, top)
    return ctw.event_scores(key, p, ctw.top_mix(*above, top), depth)


def test_decontamination_recall_of_the_radius(spark):
    """Edited items against all pairs (a radius of 64 bits lets every pair through to the exact similarity)."""
    rnd = random.Random(5)
    items = [(i, " ".join(f"w{rnd.randint(0, 400)}" for _ in range(rnd.randint(60, 200)))) for i in range(60)]
    docs = []
    for i, t in items:
        for k in range(6):
            w = t.split()
            for at in rnd.sample(range(len(w)), min(k, len(w) // 40 + 1)):  # a changed word spoils up to five shingles
                w[at] = f"new{at}"
            docs.append((10 * i + k, " ".join(["before"] * rnd.randint(0, 30) + w + ["after"] * rnd.randint(0, 30))))
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    every, found = ({(r["doc_id"], r["item_id"]): r["similarity"] for r in decontam.leaks(d, b, radius=r).collect()} for r in (64, decontam.RADIUS))
    assert len(every) > 150 and sum(v < 0.9 for v in every.values()) > 20
    assert len(found) >= 0.9 * len(every) and all(found[k] <= every[k] for k in found)


@pytest.mark.parametrize("top", [1, 2])
def test_context_tree_is_exact(top):
    """Two words: block probabilities by the recursion on explicit counts, bit by bit."""
    depth = 2
    key, n = ctw.text_events([b"ab ", b"ab ", b"ab ", b"ac "], depth)
    assert n.tolist() == [3] * 4
    u, n = ctw.tallied(key)
    got = dict(zip(u.tolist(), whole_tree(u, n, depth, top).tolist(), strict=True))

    counts = collections.defaultdict(lambda: [0, 0])
    kids = collections.defaultdict(set)
    for k, cnt in zip(u.tolist(), n.tolist(), strict=True):
        ctx, sym = [(k >> 16) & 255, (k >> 8) & 255], k & 255
        for d in range(depth + 1):
            for j in range(8):
                node = (tuple(ctx[:d]), (1 << j) | sym >> (8 - j))
                counts[node][sym >> (7 - j) & 1] += cnt
                if d:
                    kids[(tuple(ctx[: d - 1]), node[1])].add(node)

    def kt(a, b):
        return math.exp(math.lgamma(a + 0.5) + math.lgamma(b + 0.5) - math.lgamma(a + b + 1)) / math.pi

    def block(node):
        own = kt(*counts[node])
        return own if len(node[0]) == depth else 0.5 * own + 0.5 * math.prod(block(x) for x in kids[node])

    def chance(ctx, sym):
        out = 0.0
        for j in range(8):
            bit, q = sym >> (7 - j) & 1, None
            for d in range(depth, -1, -1):
                node = (tuple(ctx[:d]), (1 << j) | sym >> (8 - j))
                a = (counts[node][bit] + 0.5) / (sum(counts[node]) + 1)
                if d == depth:
                    q = a
                else:
                    x = kt(*counts[node]) / (2 * block(node))
                    q = x * a + (1 - x) * q
            out += math.log10(q)
        return out

    for k, v in got.items():
        assert v == pytest.approx(chance([(k >> 16) & 255, (k >> 8) & 255], k & 255), abs=1e-9)
    x = np.array([0.5, 1.0, 1.5, 7.9, 8.0, 123.5, 1e6])
    assert np.allclose(ctw.lgamma(x), [math.lgamma(v) for v in x], rtol=1e-10, atol=1e-10)


def test_context_tree_scores(spark, messy, nothing):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r["doc_id"]: r for r in ctw.scored(docs).collect()}
    train, ends = collections.Counter(), 0
    parsed = {r["doc_id"]: r["text"].encode().lower().split() for r in docs.collect()}
    for i, w in parsed.items():
        if zlib.crc32(str(i).encode()) % 10:
            train.update(w)
            ends += 1
    n, v = sum(train.values()) + ends, len(train) + 1
    for i, w in parsed.items():
        base = sum(math.log10((train[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w) + math.log10((ends + 0.1) / (n + 0.1 * (v + 1)))
        r = rows[i]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"], r["held_out"]) == (len(w) + 1, sum(train[x] > 0 for x in w) + 1, n, zlib.crc32(str(i).encode()) % 10 == 0)
        assert r["base_score"] == pytest.approx(base) and r["score"] < 0
    in_memory = {r["doc_id"]: r["score"] for r in ctw.scored(spark.createDataFrame(docs.collect(), docs.schema)).collect()}
    assert all(in_memory[i] == pytest.approx(rows[i]["score"]) for i in rows)
    assert ctw.scored(messy).count() == messy.count() and ctw.scored(nothing).count() == 0


def test_context_tree_runs_over_words(spark):
    texts = [b"One  two", b"", b"two one"]
    key, n = ctw.text_events([ctw.coded(t) for t in texts], 3)
    want = []
    for t in (b"\0\0 one two \n", b"\0\0 \n", b"\0\0 two one \n"):
        want += [t[i - 1] << 24 | t[i - 2] << 16 | t[i - 3] << 8 | t[i] for i in range(3, len(t))]
    assert key.tolist() == want and n.tolist() == [9, 1, 9]
    x = np.array([-3, 0, 5, 1 << 55])
    assert (ctw.unpacked(ctw.packed(x)) == x).all() and len(ctw.unpacked(ctw.packed(x[:0]))) == 0
    docs = [(i, "ab cd " * 20) for i in range(40)] + [(100, "ab cd ab cd"), (101, "cd ab ab cd"), (102, "ab ab cd cd")]
    got = {r["doc_id"]: r for r in ctw.scored(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got[100]["base_score"] == pytest.approx(got[102]["base_score"]) and got[100]["score"] > got[102]["score"] + 0.5
    # against the tree itself, in one piece and unsplit
    train = [ctw.coded(t.encode()) for i, t in docs if zlib.crc32(str(i).encode()) % 10]
    key, n = ctw.tallied(ctw.text_events([ctw.coded(t.encode()) for _, t in docs])[0])
    seen, c = ctw.tallied(ctw.text_events(train)[0])
    count = np.zeros(len(key), np.int64)
    count[np.searchsorted(key, seen)] = c
    logp = whole_tree(key, count, ctw.DEPTH, 1)
    assert whole_tree(key, count, ctw.DEPTH, 2) == pytest.approx(logp)
    words = [b"a", b"bc"]
    assert ctw.unpacked_words(ctw.packed_words(words)) == words
    for i, t in docs:
        own = ctw.text_events([ctw.coded(t.encode())])[0]
        assert got[i]["score"] == pytest.approx(logp[np.searchsorted(key, own)].sum(), abs=len(own) / ctw.UNIT)
        assert got[i]["bits_per_byte"] == pytest.approx(-got[i]["score"] * math.log2(10) / len(own))


def test_context_tree_lookup():
    rng = np.random.default_rng(1)
    for n in (1, 2, 3, 1000):
        key = np.unique(rng.integers(0, 1 << 56, n))
        value = np.arange(len(key), dtype=np.float32)
        asked = rng.integers(0, len(key), 5000)
        assert (ctw.Lookup(key, value)[key[asked]] == value[asked]).all()


def _peak(run) -> int:
    tracemalloc.start()
    run()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return peak


def test_ctw_takes_little_memory_at_once(monkeypatch):
    monkeypatch.setattr(ctw, "BLOCK_BYTES", 1 << 18)
    rng = np.random.default_rng(3)
    key = np.unique(rng.integers(0, 1 << 56, 1_000_000))
    assert _peak(lambda: ctw.Lookup(key, np.ones(len(key), np.int32))) < 56 * len(key)
    texts = [rng.integers(97, 123, 1 << 17, np.uint8).tobytes() for _ in range(32)]  # few equal events
    rows = types.SimpleNamespace(mapInArrow=lambda run, schema: run)
    batch = pa.RecordBatch.from_arrays([pa.array([1] * 32), pa.array(texts), pa.array([i % 2 == 0 for i in range(32)])], names=["chunk", "bytes", "held_out"])
    size = sum(map(len, texts))
    events = []
    assert _peak(lambda: events.extend(ctw.gathered(rows, 256)(iter([batch])))) < 45 * size
    key, n = ctw.tallied(ctw.text_events([ctw.coded(t) for t in texts])[0])
    found = np.sort(np.concatenate([ctw.unpacked(x) for x in events[0].column(3).to_pylist()]))
    assert (found == key).all()
    trained = sum(len(ctw.coded(t)) for t in texts[1::2])
    assert sum(int(ctw.unpacked(x).sum()) for x in events[0].column(4).to_pylist()) == trained


def test_ctw_joins_counts_as_merging_does():
    rng = np.random.default_rng(4)
    key, n = np.zeros(0, np.int64), np.zeros(0, np.int64)
    lots = [ctw.tallied(rng.integers(0, 50, size)) for size in (0, 30, 1, 0, 200)]
    for more, m in lots:
        key, n = ctw.joined(key, n, more, m.copy())
    for x, y in zip((key, n), ctw.merged(*(list(x) for x in zip(*lots))), strict=True):
        assert (x == y).all()


def test_context_tree_beats_the_word_model_on_held_out_texts(spark):
    """Mean log10 chance of a token over the held-out tenth of sf0.01, and one huge word."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    r = ctw.scored(docs).where("held_out").agg((F.sum("score") / F.sum("n_tokens")).alias("s"), (F.sum("base_score") / F.sum("n_tokens")).alias("b")).first()
    assert r["s"] > r["b"] + 0.05
    wide = spark.createDataFrame([(1, "x" * 300_000), (2, "y z"), (3, None)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in ctw.scored(wide).collect()}
    assert got[1]["n_tokens"] == 2 and got[1]["score"] < 0 and got[3]["n_tokens"] == 1


def test_suffix_dedup_against_brute_force(spark, messy, nothing):
    rng = random.Random(5)
    depth = 40
    parts = ["".join(rng.choice("abcdef") for _ in range(rng.randint(30, 120))) for _ in range(6)]
    docs = [(i, "".join(rng.choice([rng.choice(parts), "".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 60)))]) for _ in range(rng.randint(0, 6)))) for i in range(60)]
    docs += [(100, docs[3][1]), (101, "xy" * 60), (102, "é" * 50), (102, "é" * 50), (103, None), (None, "q" * 39)]
    seen = collections.Counter()
    for _, t in docs:
        b = (t or "").encode()
        seen.update(b[s : s + depth] for s in range(len(b) - depth + 1))
    want = []
    for i, t in docs:
        b = (t or "").encode()
        cov = [False] * len(b)
        for s in range(len(b) - depth + 1):
            if seen[b[s : s + depth]] > 1:
                cov[s : s + depth] = [True] * depth
        kept = bytes(c for c, v in zip(b, cov, strict=True) if not v)
        want.append((i, len(b), sum(cov), sum(v and (j == 0 or not cov[j - 1]) for j, v in enumerate(cov)), hashlib.sha256(kept).hexdigest()))
    d = spark.createDataFrame(docs, "doc_id long, text string")
    kind = suffix_dedup.Tokens(depth, 12)
    for crowd in (10_000, 1):  # the second sends every mixed anchor through the exploded windows
        got = [tuple(r)[:5] for r in suffix_dedup.removed(d, kind, crowd=crowd).collect()]
        assert sorted(got, key=str) == sorted(want, key=str)


def test_suffix_dedup_words_against_brute_force(spark):
    rng = random.Random(8)
    depth = 8
    parts = [" ".join(rng.choice("abcd") * rng.randint(1, 2) for _ in range(rng.randint(5, 20))) for _ in range(5)]
    docs = [(i, " \n ".join(rng.choice([rng.choice(parts), " ".join(rng.choice("efgh") for _ in range(rng.randint(1, 12)))]) for _ in range(rng.randint(0, 6)))) for i in range(60)]
    docs += [(100, docs[4][1]), (101, "x " * 30), (102, None)]
    seen = collections.Counter()
    for _, t in docs:
        w = (t or "").split()
        seen.update(tuple(w[s : s + depth]) for s in range(len(w) - depth + 1))
    want = {}
    for i, t in docs:
        w = (t or "").split()
        cov = [any(seen[tuple(w[s : s + depth])] > 1 for s in range(max(0, j - depth + 1), min(j, len(w) - depth) + 1)) for j in range(len(w))]
        want[i] = (len(w), sum(cov), sum(v and (j == 0 or not cov[j - 1]) for j, v in enumerate(cov)))
    words = suffix_dedup.Tokens(depth, 3, 8, suffix_dedup.word_hashes)
    d = spark.createDataFrame(docs, "doc_id long, text string")
    for crowd in (10_000, 1):
        got = {r["doc_id"]: (r["n_words"], r["n_words_repeated"], r["n_word_spans"]) for r in suffix_dedup.removed(d, words=words, crowd=crowd).collect()}
        assert got == want


def test_suffix_dedup_edges(spark, messy, nothing, monkeypatch):
    assert suffix_dedup.merge([(5, 9), (0, 3), (2, 4), (9, 10), (5, 9)]) == [(0, 4), (5, 10)]
    monkeypatch.setattr(suffix_dedup, "BROADCAST_BYTES", 0)  # the joins by shuffle
    assert suffix_dedup.removed(messy).count() == messy.count() and suffix_dedup.removed(nothing).count() == 0


def test_html(spark):
    tree = html_text.trained()
    assert [html_text.keep(tree, r) for h, _ in html_text.LABELLED for r in html_text.features(html_text.blocks(h))] == [int(v) for _, s in html_text.LABELLED for v in s.split()]
    page = "<title>no</title><nav>menu <a href=x>a</a></nav><article><h1>T &amp; U</h1><p>a  b\n<b>c</b><p>d&nbsp;&lt;e<script>var x='</p>'</script></article><div class='comments'>bad words of a reader</div><footer>f</footer>"
    assert html_text.main_text(page, tree) == "T & U\na b c\nd <e"
    # own and neighbours' link densities decide where no element or class names a part
    assert {"density", "density before", "words"} <= set(html_text.splits(tree))
    for bare in (0, 1):
        got = [(html_text.keep(tree, r), int(v)) for h, s in html_text.made_pages(99, 100)[bare::2] for r, v in zip(html_text.features(html_text.blocks(h)), s.split(), strict=True)]
        hit = sum(g & v for g, v in got)
        assert 2 * hit / (sum(g for g, _ in got) + sum(v for _, v in got)) >= 0.97
    plain = f"<div><a href=a>Home</a></div><div><a href=b>News</a></div><div>Harbour plan</div><div>{'the council met again ' * 9}</div><div>{'it was late by then ' * 5}</div><div><a href=c>More on this</a></div><div>Site of the town</div>"
    assert html_text.main_text(plain, tree).split("\n") == ["Harbour plan", ("the council met again " * 9).strip(), ("it was late by then " * 5).strip()]
    assert html_text.main_text("<article><h1>Head</h1><p>Te.</p><p>More of it here.</p></article><footer>end of page</footer>", tree) == "Head\nTe.\nMore of it here."
    assert html_text.main_text("<article><p>Some first words of it.</p><p><a href=a>Only a link</a></p><p>The end.</p></article>", tree) == "Some first words of it.\nOnly a link\nThe end."
    # the given pages keep their main text in an article: a plain reading of that element
    for (h,) in spark.read.parquet(f"{SF}/pages.parquet").select("html").collect():
        assert html_text.main_text(h, tree) == "\n".join(b[0] for b in html_text.blocks(h) if b[3] & 7 == 1)
    # a list of unclosed items far deeper than any page's, before and inside the article
    deep = "<nav><ul>" + "<li>item " * 3000 + "</ul></nav><article><p>Main text.</p>" + "<div>" * 5000 + "<p>Deep text.</p>" + "</div>" * 5000 + "</article><footer>end</footer>"
    assert html_text.main_text(deep, tree) == "Main text.\nDeep text."
    rows = [(1, "u", None), (2, None, ""), (3, "u", page), (3, "u", page), (None, "u", "<!-- open"), (4, "u", "<p" + " x" * 100_000)]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, text int")
    got = html_text.extract(pages).collect()
    assert len(got) == 6 and all(r["n_chars"] == len(r["text"]) for r in got)
    assert html_text.extract(pages.limit(0)).count() == 0


def test_warc(spark, tmp_path):
    big = "<p>" + "text " * 400
    rows = [(1, "http://a/1", big), (2, "http://a/2", big), (2, "http://a/2", big), (3, "u\nx", "small"), (4, None, "small"), (5, "u", None), (None, "u", big)]
    pages = spark.createDataFrame([(*r, 7) for r in rows], "page_id long, url string, html string, sha1 int")
    folder = f"file://{tmp_path}/w"
    assert warc.write_archives(pages, folder).agg(F.sum("records")).first()[0] == len(rows)
    got = sorted((tuple(r) for r in warc.read_archives(spark, folder).collect()), key=str)
    sha = lambda t: hashlib.sha1((t or "").encode()).hexdigest()
    want = sorted([(i, len((h or "").encode()), sha(h), "revisit" if h == big and i != 2 else "response", 2 if h == big and i != 2 else None) for i, _, h in rows], key=str)
    assert got == want
    d = warc.train_dictionary([b"sample text %d of some length for the dictionary" % i * 20 for i in range(50)], 1024)
    data = warc.archive(iter([warc.page_record(1, "u", b"hello", sha("hello"), None)] * 2), d)
    assert [f["warc-type"] for f, _ in warc.read_archive(data)] == ["response"] * 2
    for bad in (data[:-3], data[8:], b"", data[: len(data) - 40] + b"\0" * 40):
        with pytest.raises(warc.ArchiveError):
            list(warc.read_archive(bad))
    with pytest.raises(warc.ArchiveError):
        warc.parse_record(warc.record_bytes([("WARC-Type", "x"), ("WARC-Record-ID", "y"), ("WARC-Date", "z")], b"abc")[:-1])


def test_imatch(spark, messy, nothing):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    lex = imatch.lexicon(docs)
    got = {r["doc_id"]: r for r in imatch.edited_likeness(docs, lex).collect()}
    texts = sorted((r["doc_id"], r["text"]) for r in docs.collect())
    for n, (i, t) in enumerate(texts):
        nxt = texts[(n + 1) % len(texts)][1]
        k = len(t) // 4
        assert got[i]["edited_sha256"] == hashlib.sha256((t[: len(t) - k] + nxt[:k]).encode()).hexdigest() and got[i]["n_chars"] == len(t)
    assert sum(r["near_edited"] > r["near_next"] for r in got.values()) > 0.9 * len(got)
    df = {bytes(r["term"]): r["df"] for r in imatch.frequent_terms(docs, 0.05, docs.count()).collect()}
    true = collections.Counter(w for _, t in texts for w in set(t.encode().lower().split()))
    assert df == {w: n for w, n in true.items() if n >= 0.05 * len(texts)} and imatch.frequent_terms(docs, 0.05, docs.count(), most=3).count() == len(df)
    out = imatch.edited_likeness(messy, imatch.lexicon(messy)).collect()
    assert len(out) == messy.count() and len({r["fingerprint"] for r in out if r["doc_id"] == 5}) == 1
    assert imatch.edited_likeness(nothing, imatch.lexicon(nothing)).count() == 0
    one = imatch.edited_likeness(messy.where("doc_id = 1"), lex).first()
    assert one["near_next"] == 1.0


def test_sentencepiece(spark, messy, nothing):
    import sentencepiece

    v = spm.load_vocabulary(spm.default_model())
    coder = spm.Coder(v)
    library = sentencepiece.SentencePieceProcessor(model_file=spm.default_model())
    index = {p: i for i, (p, _, b) in enumerate(v) if p}
    unit = lambda x: round(x * spm.UNIT)

    def best(s):
        top = [0] + [-(10**18)] * len(s)
        for j in range(1, len(s) + 1):
            for n in range(1, min(coder.longest, j) + 1):
                if s[j - n : j] in index:
                    top[j] = max(top[j], top[j - n] + unit(v[index[s[j - n : j]]][1]))
            if s[j - 1] not in index:
                top[j] = max(top[j], top[j - 1] + coder.fallback * len(s[j - 1].encode()))
        return top[-1]

    rng = random.Random(2)
    for t in [*("".join(rng.choice(["th", "e ", " ", "é", "日", "🎉", "\n", "ing", "a", "0"]) for _ in range(rng.randint(1, 80))) for _ in range(150)), "thing" * 300]:
        ids = coder.encode(t)
        s = spm.MARK + t.replace(" ", spm.MARK)
        assert sum(unit(v[i][1]) if v[i][2] < 0 else coder.fallback for i in ids) == best(s)
        assert coder.decode(ids) == t and library.decode(list(ids)) == t
        whole = spm.array("i")
        held = coder.search(s, whole)
        assert whole == ids and held <= 6 * coder.longest
    out = spm.encode_decode(messy).collect()
    texts = {r["doc_id"]: r["text"] or "" for r in messy.collect()}
    assert len(out) == messy.count() and all(r["decoded_sha256"] == hashlib.sha256(texts[r["doc_id"]].encode()).hexdigest() for r in out)
    assert spm.encode_decode(nothing).count() == 0
    assert {r["text"] for r in spm.decode(spm.encode_decode(messy)).collect()} == set(texts.values())


def test_style_and_pii_fitting_see_whole_texts(spark, monkeypatch):
    assert toxicity.style("a" * 20_000 + "B" * 20_000)[2] == 0.5
    text = "plain 1 " * 3000 + "call +1 (269) 555-3296"
    monkeypatch.setattr(pii, "fit", lambda texts: texts)
    assert pii.train(spark.createDataFrame([(1, text)], "doc_id long, text string")) == [text]


def test_toxicity(spark, messy, nothing):
    rng = random.Random(4)
    plain = ["".join(rng.choice(["the", "re", "ing", "an", "to", "er"]) for _ in range(rng.randint(1, 3))) for _ in range(300)]
    rows, marks = [], []
    for i in range(600):
        words = [rng.choice(plain) for _ in range(rng.randint(5, 60))]
        bad = i % 5 == 0
        if bad:
            words.insert(rng.randrange(len(words)), rng.choice(["idiot", "vilest", "vileness", "moron"]))
        rows.append((i, " ".join(words)))
        if i < 400:
            marks.append((i, 1 if i % 7 else 0, int(bad)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame(marks, "doc_id long, quality int, toxic int")
    model = toxicity.train(docs, labels)
    got = {r["doc_id"]: r["toxic"] for r in toxicity.scores(docs, model).collect()}
    held = range(400, 600)
    assert sum(got[i] == (i % 5 == 0) for i in held) > 0.97 * len(held)
    assert toxicity.clean(docs, model).count() == sum(not v for v in got.values())
    assert toxicity.scores(messy, model).count() == messy.count() and toxicity.scores(nothing, model).count() == 0
    none = toxicity.train(docs, labels.limit(0))
    assert toxicity.scores(docs, none).where("toxic").count() == 0


def test_pipeline(spark):
    import corpus_pipeline as c
    from nbr_rank.llm.common import stored, table

    docs = table(spark, SF, "documents")
    now, sizes = docs, [docs.count()]
    for name, stage in c.STAGES:
        new = stored(stage(spark, now, SF), f"t_{name}")
        if name != "tokens":
            assert new.columns == docs.columns
        if name == "near_duplicates":
            want = simhash_bk.near_duplicates(now).select("component_id").distinct().count()
            assert new.count() == want
        if name == "personal_data":
            assert all(not pii.base_spans(r["text"]) for r in new.collect())
        now = new
        sizes.append(now.count())
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] > 0.5 * sizes[0]
    for _, stage in c.STAGES:
        assert stage(spark, docs.limit(0), SF).count() == 0


def test_warc_oracle(spark):
    import duckdb

    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM '{SF}/pages.parquet'")
    want = sorted(map(str, con.sql(warc.ORACLE["op8_warc_zstd"]).fetchall()))
    cols = con.sql(warc.ORACLE["op8_warc_zstd"]).columns
    assert sorted(str(tuple(r[c] for c in cols)) for r in warc.op8_warc_zstd(spark, SF).collect()) == want


def test_short_stretches_are_searched_in_fewer_steps_with_equal_ids():
    import random
    import time
    from array import array

    from nbr_rank.llm import spm

    coder = spm.Coder(spm.load_vocabulary(spm.default_model()))
    draw = random.Random(5)
    words = [spm.MARK * draw.randint(0, 2) + "".join(draw.choice("etaoinshrdlucmfwypéß中😀\ud800") for _ in range(draw.randint(1, 62))) for _ in range(4000)]
    took = [0.0, 0.0]
    for w in words:
        out = array("i")
        at = time.process_time()
        coder.search(w, out)
        mid = time.process_time()
        assert coder.search_short(w) == out
        took[0] += mid - at
        took[1] += time.process_time() - mid
    assert took[1] < 0.9 * took[0]
