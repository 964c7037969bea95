"""Edge cases, brute force and held-out accuracy of the ten operators."""

import hashlib
import html
import re
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from basketlab.llm import byte_bpe, decontaminate, html_labeller, jaccard_join, langid, licences, pivot_search, quality, toxicity
from basketlab.llm import queries as q
from basketlab.llm.piece_counts import PieceCounter, token_counts

tok = pytest.importorskip("basketlab._tokenizer_assets")

SCHEMA = "doc_id long, text string, score string, node string, n_tokens string"
LONG = "lorem ipsum dolor sit amet " * 20_000
TEXTS = [(1, "The quick brown fox jumps over the lazy dog"), (2, ""), (3, None), (4, "  \n\t "), (5, "日本語 ñandú ﬁ ½ ² \x1c\x85 a b"), (6, "The quick brown fox jumps over the lazy dog"), (6, "The quick brown fox jumps over the lazy dog"), (None, "no id here"), (7, "x" * 3000), (8, LONG), (9, "123 456!! ###")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, "s", "n", "t") for i, t in TEXTS], SCHEMA).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_byte_bpe_is_the_librarys(spark, odd, empty):
    import tiktoken

    path = tok.path("byte_bpe_50k.tiktoken")
    assert byte_bpe.DEFAULT_PATTERN == tok.PATTERN
    enc = tiktoken.Encoding("own", pat_str=tok.PATTERN, mergeable_ranks=byte_bpe.read_ranks(path), special_tokens={})
    want = sorted((i or 0, len(e), hashlib.sha256(" ".join(map(str, e)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()) for i, t in TEXTS for e in [enc.encode_ordinary(t or "")])
    got = sorted((r.doc_id or 0, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in byte_bpe.digests(odd, path).collect())
    assert got == want
    coded = byte_bpe.encode(odd, path)
    back = {r.doc_id: bytes(r.decoded).decode() for r in byte_bpe.decode(coded, path).collect()}
    assert back[5] == TEXTS[4][1] and back[3] == ""
    assert byte_bpe.digests(empty, path).count() == 0


def test_byte_bpe_of_long_words():
    import random

    import tiktoken

    r = random.Random(5)
    c = byte_bpe.RecursiveBpe(tok.path("byte_bpe_50k.tiktoken"), tok.PATTERN)
    enc = tiktoken.Encoding("own", pat_str=tok.PATTERN, mergeable_ranks=c.ranks, special_tokens={})
    texts = ["x" * 100_000, "日本語漢字" * 6700, "-=" * 3000 + "-", "".join(r.choices("etaoinshrdlu", k=4000)), "".join(r.choices("ab", k=3000))]
    texts.append(" ".join("".join(r.choices("ab", k=900 + k)) for k in range(40)))  # many words below LONG_BYTES
    for text, (ids, raw) in zip(texts, c.encode(texts)):
        assert list(map(int, ids.split())) == enc.encode_ordinary(text)
        assert raw == text.encode()


def test_bpe_operators_on_whole_tables(spark, data):
    """Both operators over all documents, against the libraries."""
    import sentencepiece
    import tiktoken

    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{data}/documents.parquet").collect()}
    enc = tiktoken.Encoding("own", pat_str=tok.PATTERN, mergeable_ranks=byte_bpe.read_ranks(tok.path("byte_bpe_50k.tiktoken")), special_tokens={})
    for r in q.op6_byte_bpe(spark, data).collect():
        ids = enc.encode_ordinary(texts[r.doc_id])
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest() and r.round_trip
    sp = sentencepiece.SentencePieceProcessor(model_file=tok.path("piece_bpe_32k.model"))
    got = {r.doc_id: (r.n_bytes, r.n_tokens) for r in q.op7_token_counts(spark, data).collect()}
    assert got == {i: (len(t.encode()), len(sp.encode(t))) for i, t in texts.items()}


def test_piece_counts_of_long_units():
    import random
    import time

    import sentencepiece

    path, r = tok.path("piece_bpe_32k.model"), random.Random(6)
    sp, c = sentencepiece.SentencePieceProcessor(model_file=path), PieceCounter(tok.path("piece_bpe_32k.model"))
    texts = ["".join(r.choices(a, k=200_000)) for a in ("abcdefghijklmnopqrstuvwxyz", "x", "0123456789abcdef")]
    texts += ["".join(r.choices(r.choice(["ab", "the ing", "aaab", "éaß日 x", "▁ a"]), k=r.randint(1, 60))) for _ in range(2000)]
    began = time.time()
    got = c.counts(texts)
    assert time.time() - began < 60
    assert got == [len(x) for x in sp.encode(texts)]


def test_piece_counts_are_the_librarys(odd, empty):
    import random

    import sentencepiece

    path = tok.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    got = sorted((r.doc_id or 0, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts(odd, path).collect())
    assert got == sorted((i or 0, len((t or "").encode()), n, n > 4096) for i, t in TEXTS for n in [len(sp.encode(t or ""))])
    r = random.Random(3)
    texts = ["".join(r.choice("ab \n\t▁é日<s>①0") for _ in range(r.randint(0, 40))) for _ in range(3000)]
    assert PieceCounter(path).counts(texts) == [len(x) for x in sp.encode(texts)]
    assert token_counts(empty, path).count() == 0


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def components_of(rows):
    sets = [(i, shingles(t)) for i, t in rows if i is not None]
    root = {i: i for i, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for (a, x), (b, y) in combinations(sets, 2):
        if x and y and 100 * len(x & y) >= 75 * len(x | y):
            a, b = sorted((find(a), find(b)))
            root[b] = a
    return {i: find(i) for i in root}


def test_jaccard_join_against_brute_force(spark, odd, empty, data):
    r = np.random.default_rng(0)
    base = [" ".join(f"w{k}" for k in r.integers(0, 400, 80)) for _ in range(4)]
    rows, n = [], 100
    for b in base:
        for edits in (0, 1, 1, 2, 3, 4, 5, 6, 2, 3):
            w = b.split()
            for e in r.integers(0, 80, edits):
                w[e] = f"z{r.integers(1000)}"
            rows.append((n, " ".join(w)))
            n += 1
    rows += [(n + k, base[0] + " " + base[k % 4]) for k in range(6)] + [(n + 10, "one two three"), (n + 11, "ONE  two\nthree"), (n + 12, "one two three four")]
    rows += [(i, t) for i, t in TEXTS if i is None or i < 100]
    docs = spark.createDataFrame([(i, t, "s", "n", "t") for i, t in rows], SCHEMA)
    got = jaccard_join.join(docs).collect()
    want = components_of(rows)
    assert len(got) == len(rows)
    assert {x.doc_id: x.component_id for x in got if x.doc_id is not None} == want
    assert all(x.component_id is None for x in got if x.doc_id is None)
    size = {i: len(shingles(t)) for i, t in rows}
    assert all(x.n_shingles == size[x.doc_id] for x in got)
    kept = jaccard_join.one_of_each(docs)
    assert kept.columns == docs.columns and {x.doc_id for x in kept.collect()} == {*want.values(), None}
    assert jaccard_join.join(empty).count() == 0


def test_components_end_as_stars(spark):
    r = np.random.default_rng(6)
    graphs = [[(2, 5), (5, 4), (4, 3), (3, 1)]]  # after one round node 3 hangs on 1 and on 2
    for _ in range(3):
        ids = [int(i) for i in r.permutation(60)]
        graphs.append([(ids[k], ids[k + 1]) for k in range(59) if k % 12 != 11])
    for edges in graphs:
        root = {x: x for e in edges for x in e}
        for _ in root:
            for a, b in edges:
                root[a] = root[b] = min(root[a], root[b])
        got = [(x.node, x.comp) for x in jaccard_join.components(spark.createDataFrame(edges, "a long, b long")).collect()]
        assert sorted(got) == sorted(root.items())


def test_few_edges_are_joined_in_one_task(spark, monkeypatch):
    from pathlib import Path

    from basketlab.llm import arrowtext

    r = np.random.default_rng(8)
    edges = [(int(a), int(b)) for a, b in r.integers(-150, 150, (200, 2))] + [(k, k + 1) for k in range(1000, 1100)] + [(7000, 7000)]
    root = {x: x for a, b in edges if a != b for x in (a, b)}
    for _ in root:
        for a, b in edges:
            if a != b:
                root[a] = root[b] = min(root[a], root[b])
    frame = spark.createDataFrame(edges, "a long, b long")
    folder = Path(arrowtext.shared_folder(spark).removeprefix("file:"))
    files = lambda: {p for p in folder.rglob("part-*")}
    for alone in (jaccard_join.ALONE_PARTS, 0):  # in one task; in rounds of all
        had = files()
        found = jaccard_join.components(frame, 1, alone)
        assert alone == 0 or len(files() - had) == 1
        assert sorted(map(tuple, found.collect())) == sorted(root.items())
    assert jaccard_join.components(frame.where("a is null")).count() == 0

    import pyarrow as pa

    monkeypatch.setattr(jaccard_join, "FOREST_ROWS", 20)
    batches = (pa.RecordBatch.from_arrays([pa.array([max(e)]), pa.array([min(e)])], names=["u", "v"]) for e in edges if e[0] != e[1])
    assert sorted(x for b in jaccard_join.forest_of(batches) for x in zip(*(c.to_pylist() for c in b.columns))) == sorted(root.items())


def test_workers_give_memory_back_without_other_processes(monkeypatch):
    import subprocess

    from basketlab.llm import arrowtext

    started = []
    monkeypatch.setattr(subprocess.Popen, "__init__", lambda self, *a, **b: started.append(a) or (_ for _ in ()).throw(OSError()))
    for _ in range(2):
        arrowtext.release()
    assert not started and arrowtext._trim() is not None


def test_repeated_rows_leave_one_of_each(spark):
    texts = [" ".join(f"{c}{k}" for k in range(20)) for c in "abcd"]
    rows = [(1, texts[0]), (1, texts[0]), (2, texts[0]), (5, texts[1]), (5, texts[2]), (5, texts[3]), (6, texts[1]), (7, texts[2]), (8, texts[3]), (9, ""), (9, ""), (None, texts[0]), (None, texts[0])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(x.doc_id, x.component_id) for x in jaccard_join.join(docs).collect()}
    assert got == {(1, 1), (2, 1), (5, 5), (6, 5), (7, 5), (8, 5), (9, 9), (None, None)}
    assert sorted(x.doc_id or 0 for x in jaccard_join.one_of_each(docs).collect()) == [0, 0, 1, 5, 9]


def varied_sets(n, seed=4):
    r = np.random.default_rng(seed)
    base = [np.unique(r.integers(0, 2**63, int(k)).astype(np.uint64)) for k in (60, 70, 120, 130, 9)]
    sets = []
    for k in range(n):
        b = base[k % 5]
        keep = b[r.random(len(b)) > r.choice([0.02, 0.1, 0.2, 0.5])]
        sets.append(np.unique(np.r_[keep, r.integers(0, 2**63, int(r.integers(1, 12))).astype(np.uint64)]))
    return sets


def partition(pairs, n, start):
    root = {int(c): int(c) for c in start}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, j in pairs:
        x, y = sorted((find(int(start[i])), find(int(start[j]))))
        root[y] = x
    return [find(int(start[i])) for i in range(n)]


@pytest.mark.parametrize("percent", [30, 40, 75, 100])
def test_rtree_joins_what_brute_force_joins(percent):
    sets, r = varied_sets(300), np.random.default_rng(5)
    pts, size, comp = [jaccard_join.point(s) for s in sets], np.array([len(s) for s in sets]), r.integers(0, 200, 300)
    got = list(jaccard_join.spanning(size, comp, pts, percent, jaccard_join.Overlaps(sets)))
    linked = [(i, j) for i, j in combinations(range(300), 2) if jaccard_join.reaches(len(np.intersect1d(sets[i], sets[j])), size[i], size[j], percent)]
    assert partition(got, 300, comp) == partition(linked, 300, comp) and len(got) < 300
    near = partition(jaccard_join.spanning(size, comp, pts, percent), 300, comp)
    assert all(near[i] == near[j] for i, j in linked)
    assert all((jaccard_join.point_of(jaccard_join.point_bytes(p)) == p).all() for p in pts)


@pytest.mark.parametrize("percent,limits", [(75, {}), (75, {"family_nodes": 8, "tree_nodes": 16, "hot_rows": 4}), (75, {"family_nodes": 6, "tree_nodes": 500}), (40, {"family_nodes": 16, "tree_nodes": 40}), (30, {}), (100, {})])
def test_jaccard_join_of_large_groups(spark, percent, limits):
    """Groups of near copies around the threshold, whatever the limits that deal them out."""
    r = np.random.default_rng(8)
    rows = []
    for g, size in enumerate((120, 40, 9)):
        base = [f"g{g}w{k}" for k in range(48)]
        for _ in range(size):
            w = list(base)
            for e in r.integers(0, 48, int(r.integers(0, 4))):
                w[e] = f"z{r.integers(10**6)}"
            rows.append((len(rows) * 7 % 1000, " ".join(w[: int(r.integers(30, 49))] if g == 1 else w)))
    passage = " ".join(f"p{k}" for k in range(50))
    rows += [(1000 + k, passage + " " + " ".join(f"u{k}x{x}" for x in range(int(r.integers(4, 30))))) for k in range(60)]
    sets = [(i, shingles(t)) for i, t in rows]
    root = {i: i for i, _ in rows}
    for (a, x), (b, y) in combinations(sets, 2):
        if 100 * len(x & y) >= percent * len(x | y):
            a, b = root[a], root[b]
            root = {k: min(a, b) if v in (a, b) else v for k, v in root.items()}
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {x.doc_id: x.component_id for x in jaccard_join.Join(docs, percent=percent, **limits).run().collect()}
    assert got == root


def test_decontamination_shuffles_no_text(spark, monkeypatch):
    item = " ".join(f"token{k}" for k in range(30))
    rows = [(k, item if k % 5 == 0 else f"text {k} of other words") for k in range(40)] + [(None, item)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    items = spark.createDataFrame([(1, item)], "item_id long, text string")
    want = sorted(t for i, t in rows if i is None or i % 5)
    kept = decontaminate.clean(docs, items)
    assert sorted(r.text for r in kept.collect()) == want
    plan = kept._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan and "Exchange hashpartitioning" not in plan
    monkeypatch.setattr(decontaminate, "FEW_IDS", 3)
    many = decontaminate.clean(docs, items)
    assert sorted(r.text for r in many.collect()) == want
    assert "BroadcastHashJoin" not in many._jdf.queryExecution().executedPlan().toString()


def test_decontamination_tolerates_substitutions(spark, empty):
    item = " ".join(f"token{k}" for k in range(30))
    hit = [w if k % 9 != 4 else "other" for k, w in enumerate(item.split())]
    rows = [(1, "some words before " + item + " and after"), (2, "X, " + ", ".join(hit).upper() + "!"), (3, "nothing of the kind " * 9), (4, None), (5, ""), (1, "some words before " + item + " and after"), (6, " ".join(item.split()[:5])), (7, "ask: tiny item here, yes"), (None, item), (8, " ".join(item.split()[10:25]))]
    docs = spark.createDataFrame([(i, t, "s", "n", "t") for i, t in rows], SCHEMA)
    items = spark.createDataFrame([(10, item), (11, "tiny item here"), (12, None), (13, ""), (None, item), (10, item)], "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.matched for r in decontaminate.report(docs, items).collect()}
    assert set(got) == {(1, 10), (2, 10), (7, 11), (8, 10)} and got[1, 10] == 30 and got[8, 10] == 15
    kept = decontaminate.clean(docs, items)
    assert kept.columns == docs.columns and sorted((r.doc_id or 0) for r in kept.collect()) == [0, 3, 4, 5, 6]
    assert decontaminate.report(empty, items).count() == 0 and decontaminate.report(docs, items.limit(0)).count() == 0


def allowed(n, unequal):
    """Every (length, unequal places): up to ``unequal`` of n words are others or beyond an end."""
    for p in range(unequal + 1):
        for q in range(unequal + 1 - p):
            yield from ((n - p - q, set(c)) for c in combinations(range(n - p - q), unequal - p - q))


def test_seeds_hit_every_allowed_pattern():
    def hit(masks, length, bad):
        return any(all(k + i not in bad for i, one in enumerate(m) if one == "1") for m in masks for k in range(length - len(m) + 1))

    assert all(hit(decontaminate.MASKS, *x) for x in allowed(12, 3))
    assert all(hit(decontaminate.SHORT_MASKS, *x) for n in range(8, 12) for x in allowed(n, n - -(-75 * n // 100)))
    for masks in (decontaminate.MASKS, decontaminate.SHORT_MASKS):
        assert all(len(m) == len(masks[0]) and m[0] == m[-1] == "1" for m in masks)


def test_decontamination_finds_regular_substitutions(spark):
    items, rows = [], []
    for n in (8, 10, 11, 12, 15, 30, 50):
        words = [f"i{n}word{k}" for k in range(n)]
        items.append((n, " ".join(words)))
        rows += [(n * 10 + o, "before it " + " ".join("other" if k % 4 == o else w for k, w in enumerate(words)) + " after it") for o in range(4)]
    want = {(i, i // 10) for i, _ in rows if i // 10 >= 12 or 100 * sum(k % 4 != i % 10 for k in range(i // 10)) >= 75 * (i // 10)}
    rows += [(1, " ".join(items[3][1].split()[3:])), (2, " ".join(items[0][1].split()[:6]))]
    want |= {(1, 12), (2, 8)}
    docs, held = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    assert {(r.doc_id, r.item_id) for r in decontaminate.report(docs, held).collect()} == want


def test_decontamination_by_long_items(spark):
    """An item of 20,000 words is cut into segments; stretches over their seams are found, and
    equal words are counted once."""
    words = [f"long{k}" for k in range(20_000)]
    near = words[:600]
    near[100:103] = ["a", "b", "c"]
    rows = [(1, "x " + " ".join(words[250:262]) + " y"), (2, " ".join(words[10_000:10_900])), (3, " ".join(words[250:258])), (4, " ".join(near)), (5, "unrelated words " * 30), (6, " ".join(words[-12:]))]
    docs, items = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(7, " ".join(words))], "item_id long, text string")
    got = {r.doc_id: (r.item_id, r.matched, r.best, r.n_words) for r in decontaminate.report(docs, items).collect()}
    assert got == {1: (7, 12, 12, 20_000), 2: (7, 900, 12, 20_000), 4: (7, 597, 12, 20_000), 6: (7, 12, 12, 20_000)}


def test_decontamination_of_a_whole_table(spark, data):
    """The query against every alignment of every document and item."""
    want = set()
    split = re.compile(r"[\x00-/:-@\[-`{-\x7f]+").split
    docs = {r.doc_id: [w for w in split((r.text or "").lower()) if w] for r in spark.read.parquet(f"{data}/documents.parquet").collect()}
    items = {r.item_id: [w for w in split((r.text or "").lower()) if w] for r in spark.read.parquet(f"{data}/benchmark.parquet").collect()}
    place = {}
    for i, w in items.items():
        for k, x in enumerate(w):
            place.setdefault(x, []).append((i, k))
    for d, w in docs.items():
        equal = {}
        for k, x in enumerate(w):
            for i, at in place.get(x, ()):
                equal.setdefault((i, k - at), []).append(at)
        for (i, _), hits in equal.items():
            n = len(items[i])
            width, flags = min(n, 12), np.zeros(n, int)
            flags[hits] = 1
            if 100 * np.convolve(flags, np.ones(width, int), "valid").max() >= 75 * width:
                want.add((d, i))
    assert {(r.doc_id, r.item_id) for r in q.op5_decontamination(spark, data).collect()} == want and want


def test_pivot_search_is_exact(spark):
    r = np.random.default_rng(2)
    v = r.normal(0, 0.2, (400, 8))
    v[10:40] = v[10]
    rows = [(int(i), [float(x) for x in e]) for i, e in enumerate(v)] + [(1000, None), (1050, [float("nan")] * 8), (1100, [None] * 8), (1150, []), (None, [0.1] * 8), (50, [float(x) for x in v[50]])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = sorted((x.query_id, x["rank"], x.vec_id, x.score) for x in pivot_search.search(frame).collect())
    e = np.floor(256 * v.astype(np.float32).astype(np.float64)).astype(np.int64)
    want = []
    for a in range(0, 400, 50):
        best = sorted(((-int(e[a] @ e[b]), b) for b in range(400) if b != a))[:5]
        want += [(a, k, b, -s) for k, (s, b) in enumerate(best, 1)]
    assert got == sorted(want)
    assert pivot_search.search(frame.limit(0)).count() == 0


def test_pivots_save_work():
    r = np.random.default_rng(3)
    v = np.floor(256 * np.vstack([r.normal(c, 0.01, (200, 6)) for c in (-1, 0, 1)])).astype(np.int64)
    top = int((v**2).sum(1).max())
    lift = pivot_search.lifted(v, top)
    s = pivot_search.Search(np.array([0]), v[:1], pivot_search.choose_pivots(lift, 16), top, 5)
    s.add(np.arange(600), v)
    assert s.evaluated < 600


def test_html_text(spark, data):
    pages = spark.read.parquet(f"{data}/pages.parquet")
    got = {r.page_id: r for r in q.op9_html_text(spark, data).collect()}
    for p in pages.collect():
        body = re.search(r"<article>(.*?)</article>", p.html, re.S).group(1)
        parts = (" ".join(html.unescape(re.sub(r"<[^>]*>", "", x)).split()) for x in re.split(r"</?(?:p|h1)>", body))
        assert got[p.page_id].text == "\n".join(x for x in parts if x)
        assert got[p.page_id].n_chars == len(got[p.page_id].text)
    net = html_labeller.fit(pages)
    other = "<html><body><header class=site><h1>Site</h1></header><nav><a href=x>Home</a></nav><main><article><h1>Title &amp; more</h1><p>First  para<br>graph of text.<p>Second one here.<!-- no --></article></main><aside class='sidebar'><p>Read also this.</p></aside><div class='comments'><p>I disagree!</p></div><script>var a='<p>x</p>'</script><footer>(c)</footer>"
    rows = spark.createDataFrame([(1, "u", other), (2, "u", None), (3, None, ""), (4, "u", "plain < text"), (1, "u", other)], "page_id long, url string, html string")
    out = html_labeller.extract(rows, net).collect()
    assert [r.text for r in out if r.page_id == 1] == ["Title & more\nFirst para graph of text.\nSecond one here."] * 2
    assert [(r.text, r.n_chars) for r in out if r.page_id in (2, 3)] == [("", 0)] * 2
    assert html_labeller.extract(rows.limit(0), html_labeller.fit(rows.limit(0))).count() == 0


def test_html_text_on_other_skeletons(spark, data):
    """Pages without an article element, a very long page, and columns that clash."""
    a = "The committee met on Tuesday to discuss the new plan for the river bank. Several members spoke against it."
    b = "It was decided that the work should begin in early spring, after the floods have gone down."
    pages = {
        1: (f"<header><a href=/>Home</a></header><nav><a href=a>News</a></nav><main><section><h2>River plan</h2><p>{a}</p><pre>x = 1\ny = 2</pre></section></main><footer>(c) 2020</footer>", ["River plan", a, "x = 1 y = 2"]),
        2: (f"<div><a href=a>Home</a> <a href=b>News</a></div><div><div><p>{a}</p><p>{b}</p><p>{a}</p></div></div><div><a href=x>Terms</a> <a href=y>Privacy</a></div>", [a, b, a]),
        3: (f"<table><tr><td><a href=a>Home</a></td></tr></table><table><tr><td><p>{a}</p><p>{b}</p></td></tr></table>", [a, b]),
        4: (f"<div class=menu><ul><li><a href=a>Home</a></li></ul></div><div id=content><h1>Title</h1><p>{a}</p><ul><li>First point here.</li></ul><div class=ad>Buy now!</div><p>{b}</p></div><div class=sidebar><p>Read also this.</p></div><div id=comments><p>I disagree with all of this.</p></div>", ["Title", a, "First point here.", b]),
        5: ("<nav><a href=a>Top</a></nav><article>" + f"<p>{a}<p>{b}" * 20_000 + "</article>", [a, b] * 20_000),
    }
    rows = [(k, "u", f"<html><body>{h}</body></html>", "clash", 1) for k, (h, _) in pages.items()]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars int")
    net = html_labeller.fit(spark.read.parquet(f"{data}/pages.parquet"))
    got = {r.page_id: r.text for r in html_labeller.extract(frame, net).collect()}
    # Nothing names the places of page 2: some of its paragraphs may be missed, nothing else is taken.
    assert got[2] and set(got.pop(2).split("\n")) <= set(pages.pop(2)[1])
    assert got == {k: "\n".join(want) for k, (_, want) in pages.items()}


def test_gradients_of_the_labeller():
    r = np.random.default_rng(0)
    net = html_labeller.BiLstm(5, 3)
    x, mask = r.standard_normal((4, 2, 5)).astype(np.float32), np.array([[1, 1], [1, 1], [1, 0], [1, 0]], bool)
    y = np.array([[1, 0], [0, 1], [1, -1], [0, -1]], np.float32)
    g, _ = net.gradients(x, mask, y)
    for key in net.p:
        k = tuple(r.integers(0, s) for s in net.p[key].shape)
        old = net.p[key][k]
        net.p[key][k] = old + 1e-2
        up = net.gradients(x, mask, y)[1]
        net.p[key][k] = old - 1e-2
        down = net.gradients(x, mask, y)[1]
        net.p[key][k] = old
        assert abs((up - down) / 2e-2 - g[key][k]) < 2e-3


def test_language(spark, odd, empty, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    lang = {r.doc_id: r.lang for r in docs.collect()}
    got = q.op1_language(spark, data).collect()
    held = [r for r in got if r.held_out]
    assert len(got) == len(lang) and np.mean([lang[r.doc_id] == r.lang_pred for r in held]) > 0.95
    assert all(0 <= r.score <= 1 for r in got)
    model = langid.fit(docs)
    by = {r.doc_id: r for r in langid.predict(odd, model).collect()}
    assert by[2].lang_pred == by[3].lang_pred == by[4].lang_pred == "und" and by[2].rejected and by[1].lang_pred != "und"
    kept = langid.accepted(odd, model)
    assert kept.columns == odd.columns and {3, 2, 4}.isdisjoint(r.doc_id for r in kept.collect())
    assert langid.predict(empty, model).count() == 0 and langid.fit(docs.limit(0)).languages == []


def test_toxicity_search_is_exact():
    r = np.random.default_rng(1)
    rows = []
    for _ in range(300):
        t = np.sort(r.choice(30, int(r.integers(1, 5)), replace=False))
        w = r.random(len(t)) + 0.1
        rows.append((t, w / np.linalg.norm(w)))
    index = toxicity.BlockMaxIndex(rows, 30)
    full = np.zeros((300, 30))
    for k, (t, w) in enumerate(rows):
        full[k, t] = w
    for k in range(40):
        got, score = index.search(rows[k][0].tolist(), rows[k][1].tolist(), 10)
        s = full @ full[k]
        assert np.allclose(score, np.sort(s)[::-1][:10]) and np.allclose(s[got], score)


def test_toxicity_edges(spark, odd, empty, data):
    docs, labels = spark.read.parquet(f"{data}/documents.parquet"), spark.read.parquet(f"{data}/labels.parquet")
    model = toxicity.fit(docs, labels)
    got = toxicity.predict(odd, model).collect()
    assert len(got) == len(TEXTS) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    assert toxicity.accepted(odd, model).columns == odd.columns
    assert toxicity.predict(empty, model).count() == 0
    none = toxicity.fit(docs, labels.limit(0))
    assert {r.score for r in toxicity.predict(odd, none).collect()} == {0.0}


def test_licences(spark, empty):
    rows = [(1, "Some text.\nLicensed under the Apache License, Version 2.0.\nmore"), (2, "Released under the MIT License."), (3, "Your driving license expires next year."), (4, None), (5, ""), (6, "a\n\nThis work is licensed under the GNU General Public License, version 3."), (2, "Released under the MIT License."), (None, "Licensed under CC BY-NC 4.0.")]
    docs = spark.createDataFrame([(i, t, "s", "n", "t") for i, t in rows], SCHEMA)
    model = licences.train(["The river runs past the old mill.", "Nothing to see in this line of words.", "He said that the work was done."] * 30)
    got = sorted((r.doc_id or 0, r.paragraph, r.family) for r in licences.scan(docs, model).where("confirmed").collect())
    assert got == [(0, 0, "CC-BY-NC"), (1, 1, "Apache"), (2, 0, "MIT"), (2, 0, "MIT"), (6, 2, "GPL")]
    assert licences.scan(empty, model).count() == 0 and licences.fit(empty).classes[0] == licences.UNKNOWN


def test_licence_paragraphs(spark):
    header = """# Some code\n#\n# This program is free software: you can redistribute it and/or modify\n# it under the terms of the GNU General Public License as published by\n# the Free Software Foundation, either version 3 of the License, or\n# (at your option) any later version.\n\nint main() {}"""
    assert [x for x in licences.paragraphs(header)][1][0] == 2 and len(list(licences.paragraphs(header))) == 3
    assert list(licences.paragraphs("")) == [] and list(licences.paragraphs("a\n\nb")) == [(0, "a", ["a"]), (2, "b", ["b"])]
    model = licences.train(["The river runs past the old mill.", "Nothing to see in this line of words.", "He said that the work was done."] * 30)
    docs = spark.createDataFrame([(1, header), (2, "word " * 200_000 + "\nReleased under the MIT License."), (3, "A line of a list that is long enough to be wrapped | and no sentence\nReleased under the MIT License.")], "doc_id long, text string")
    got = {(r.doc_id, r.paragraph, r.family) for r in licences.scan(docs, model).where("confirmed").collect()}
    assert {(1, 2, "GPL"), (2, 1, "MIT")} < got and {x[::2] for x in got} == {(1, "GPL"), (2, "MIT"), (3, "MIT")}
    # The vocabulary passes over nothing that scoring would call a family.
    lines = [" ".join(licences.words_of(x)) for x in (*licences.NEAR_MISSES, *(t for f in licences.TEMPLATES.values() for t in f))]
    r = np.random.default_rng(1)
    words = sorted({w for x in lines for w in x.split()})
    for _ in range(2000):
        w = list(r.choice(words, int(r.integers(1, 8))))
        if model.vocabulary is not None and model.vocabulary.isdisjoint(w):
            assert licences.classify("", model, w)[0] == licences.UNKNOWN


def test_quality(spark, odd, empty, data):
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{data}/labels.parquet").collect()}
    got = {r.doc_id: r for r in q.op10_quality(spark, data).collect()}
    good = [got[d].keep for d, v in labels.items() if v == 1]
    bad = [got[d].keep for d, v in labels.items() if v == 0]
    assert np.mean(good) > 0.95 and np.mean(bad) < 0.3
    model = quality.fit(odd)
    assert quality.predict(odd, model).count() == len(TEXTS) and quality.kept(odd, model).columns == odd.columns
    assert quality.predict(empty, quality.fit(empty)).count() == 0


def test_pipeline_keeps_what_each_stage_says(spark, data):
    import corpus_pipeline as p

    assert [len(s) for s in p.STAGES] == [2] * 5
    docs = spark.read.parquet(f"{data}/documents.parquet")
    ids = [{r.doc_id for r in docs.collect()}]
    frame = docs
    for name, stage in p.STAGES[:-1]:
        frame = stage(spark, frame, data)
        assert frame.columns == docs.columns, name
        frame = spark.createDataFrame(frame.toPandas(), docs.schema)
        ids.append({r.doc_id for r in frame.collect()})
        assert ids[-1] <= ids[-2]
    text = {r.doc_id: r.text for r in docs.collect()}
    assert ids[3] == set(components_of([(i, text[i]) for i in sorted(ids[2])]).values())
    assert len(ids[1]) > 0.95 * len(ids[0])
    assert p.STAGES[-1][1](spark, frame, data).count() == len(ids[-1])


def test_pipeline_on_odd_repeated_and_empty_tables(spark, data, tmp_path):
    """``run`` itself: nulls, empty and very long texts, repeated rows, a clashing column."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{data}/documents.parquet").withColumn("node", F.when(F.col("doc_id") >= 0, "n"))
    long = "one long text of common words, " * 4000
    odd = spark.createDataFrame([(9001, None, "en", "s", 0, "n"), (9002, "", "en", "s", 0, "n"), (9003, long, "en", "s", len(long), "n"), (9003, long, "en", "s", len(long), "n"), (9004, long, "en", "s", len(long), "n"), (9005, "42 -- 17", None, None, None, None)], docs.schema)
    spark.read.parquet(f"{data}/labels.parquet").write.parquet(f"{tmp_path}/labels.parquet")
    spark.read.parquet(f"{data}/benchmark.parquet").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs.unionByName(docs.limit(20)).unionByName(odd).write.parquet(f"{tmp_path}/documents.parquet")
    got = [r.doc_id for r in p.run(spark, str(tmp_path)).collect()]
    plain = {r.doc_id for r in p.run(spark, data).collect()}
    assert len(got) == len(set(got)) and {9001, 9002, 9004, 9005}.isdisjoint(got)
    assert len(plain ^ (set(got) - {9003})) <= 0.02 * len(plain)
    docs.limit(0).write.mode("overwrite").parquet(f"{tmp_path}/documents.parquet")
    assert p.run(spark, str(tmp_path)).count() == 0
