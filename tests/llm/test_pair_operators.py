import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F
from test_text_operators import docs_of, words

from relinfer.llm import embedding_duplicates, licences, near_duplicates, revisits
from relinfer.llm.components import components


def forest(ids, links):
    up = {i: i for i in ids}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {i: root(i) for i in ids}


def test_components(spark):
    rng = random.Random(2)
    links = [(k, k + 1) for k in range(50)] + [(100, k) for k in range(101, 130)] + [tuple(rng.sample(range(200, 400), 2)) for _ in range(120)] + [(7, 7)]
    got = {r["id"]: r["component"] for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    ids = {x for a, b in links for x in (a, b)}
    assert got == {k: v for k, v in forest(ids, links).items()}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def edited(rng, text, share):
    w = text.split()
    for k in rng.sample(range(len(w)), int(len(w) * share)):
        w[k] = f"new{rng.randrange(10**6)}"
    return " ".join(w)


def test_near_duplicates_equal_brute_force(spark):
    rng = random.Random(11)
    base = [words(rng, rng.randrange(60, 300), 3000) for _ in range(40)]
    passage = words(rng, 120, 3000)
    texts = base + [edited(rng, b, 0.01) for b in base[:20]] + [edited(rng, b, 0.3) for b in base[:10]] + [base[0]] * 30 + [base[1].upper()] + [passage + " " + words(rng, 80, 3000) for _ in range(30)]
    texts += [None, "", "!!", "one", "one", "two words", "x " * 30000]
    df = docs_of(spark, texts)
    got = {r.doc_id: r for r in near_duplicates.groups(df).collect()}
    idf = near_duplicates.idf_table(near_duplicates.document_frequencies(df), len(texts))
    vec = [near_duplicates.vector(t or "", idf) for t in texts]
    links = [(i, j) for i in range(len(texts)) for j in range(i) if len(vec[i][0]) and len(vec[j][0]) and near_duplicates.weighted_jaccard(vec[i], vec[j]) >= 0.8]
    want = forest(range(len(texts)), links)
    assert {k: r.component_id for k, r in got.items()} == want
    assert all(r.kept == (r.component_id == k) for k, r in got.items())
    kept = near_duplicates.keep_one(df)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} == {k for k, v in want.items() if k == v}
    assert near_duplicates.groups(df.limit(0)).count() == 0


def test_near_copies_within_a_large_group_of_copies(spark):
    """Copies with edits of their own: idf makes the edits outweigh what the group shares, tf does not."""
    rng = random.Random(31)
    base = [words(rng, 200, 3000) for _ in range(2)]
    copies = [edited(rng, base[0], 0.01) for _ in range(80)] + [base[0]] * 20 + [edited(rng, base[1], 0.04) for _ in range(30)]
    texts = copies + [words(rng, 100, 3000) for _ in range(200)]
    df = docs_of(spark, texts)
    kinds = [near_duplicates.idf_table(near_duplicates.document_frequencies(df), len(texts)), np.ones(2)]
    vec = [[near_duplicates.vector(t, k) for k in kinds] for t in texts]
    links = [(i, j) for i in range(len(texts)) for j in range(i) if max(near_duplicates.weighted_jaccard(*x) for x in zip(vec[i], vec[j])) >= 0.8]
    want = forest(range(len(texts)), links)
    assert {want[k] for k in range(100)} == {0}
    assert {r.doc_id: r.component_id for r in near_duplicates.groups(df).collect()} == want


def test_near_misses_of_a_large_group_are_not_verified(spark, monkeypatch):
    """Copies of one text that are just too far from each other, some of which have twins: few pairs but the twins are verified, and all links are found."""
    rng = random.Random(41)
    base = words(rng, 700, 4000)
    copies = [edited(rng, base, 0.016) for _ in range(160)]
    texts = copies + [edited(rng, c, 0.003) for c in copies[5:25]] + [words(rng, 100, 4000) for _ in range(40)]
    df = docs_of(spark, texts)
    asked, true = [], near_duplicates.verified

    def verified(docs, sketch, n, pairs, *more):
        asked.append(pairs.count())
        return true(docs, sketch, n, pairs, *more)

    monkeypatch.setattr(near_duplicates, "verified", verified)
    got = {r.doc_id: r.component_id for r in near_duplicates.groups(df).collect()}
    kinds = [near_duplicates.idf_table(near_duplicates.document_frequencies(df), len(texts)), np.ones(2)]
    vec = [[near_duplicates.vector(t, k) for k in kinds] for t in texts]
    near = {(j, i): max(near_duplicates.weighted_jaccard(*x) for x in zip(vec[i], vec[j])) for i in range(180) for j in range(i)}
    assert sum(0.7 < s < 0.8 for s in near.values()) > 8000
    assert got == forest(range(len(texts)), [p for p, s in near.items() if s >= 0.8])
    assert len(asked) == 2 and asked[1] < 1000


def test_differences_of_long_texts_are_whole(spark, monkeypatch):
    """Texts that differ from their anchor in more than 256 elements: all of these are kept, so a pair's shared weight is told without an
    estimate, a step at most too low. Pairs are dealt to tasks by one join."""
    rng = random.Random(43)
    base = words(rng, 2000, 9000)
    texts = [base, *[edited(rng, base, 0.02) for _ in range(6)]]
    df = docs_of(spark, texts)
    joins, cut = [], near_duplicates.cut

    def counted(df, name, *more, **options):
        if name == "near-sides":
            joins.append(df._jdf.queryExecution().optimizedPlan().toString().count("Join Inner"))
        return cut(df, name, *more, **options)

    monkeypatch.setattr(near_duplicates, "cut", counted)
    pairs = spark.range(1, 7).selectExpr("0L AS a", "id AS b")
    rows = {r.rep: r for r in near_duplicates.differences(df, near_duplicates.sketches(df, 7), 7, pairs).where("kind").collect()}
    assert sorted(rows) == [1, 2, 3, 4, 5, 6] and all(256 < r.own == len(r.ids) and r.top == np.inf for r in rows.values())
    vec = [near_duplicates.vector(t, np.ones(2)) for t in texts]
    for x in range(1, 7):
        for y in range(1, x):
            a, b = rows[x], rows[y]
            both = a.base - a.gone - b.gone + len(set(a.ids) & set(b.ids))
            assert abs(both / (vec[x][1].sum() + vec[y][1].sum() - both) - near_duplicates.weighted_jaccard(vec[x], vec[y])) < 0.001
    assert joins == [1]


def test_hashes_travel_in_few_bytes():
    rng = np.random.default_rng(6)
    for n, base in ((1, 0), (5000, 7 << 40), (3, (1 << 50) - (1 << 20))):
        h = np.sort(rng.integers(base, base + (1 << 20), n).astype(np.uint64))
        thin = near_duplicates._thin(h, base)
        assert len(thin) <= 3 * n + 1 and (near_duplicates._full(thin, base) == h).all()
    h = np.array([0, (1 << 50) - 1], np.uint64)
    assert (near_duplicates._full(near_duplicates._thin(h, 0), 0) == h).all()


@pytest.mark.parametrize("entries", [1 << 22, 64])
def test_document_frequencies_are_exact(spark, monkeypatch, entries):
    monkeypatch.setattr(near_duplicates, "RANGE_ENTRIES", entries)
    monkeypatch.setattr(near_duplicates, "BLOCK_BYTES", 4000)
    rng = random.Random(21)
    base = words(rng, 80, 3000)
    texts = [base + " " + words(rng, 60, 3000) for _ in range(40)] + [words(rng, 100, 3000) for _ in range(40)] + ["one", "a b c d e a b c d e a b c d e", None, ""]
    df = Counter()
    sets = []
    for t in texts:
        w = (t or "").split()
        sets.append(Counter(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else Counter())
        df.update(sets[-1].keys())
    docs = docs_of(spark, texts)
    got = {r.doc_id: r for r in near_duplicates.frequencies(docs).collect()}
    assert set(got) == {k for k, s in enumerate(sets) if s}
    for k, r in got.items():
        seen = sorted(zip(np.frombuffer(r.times, np.int32).tolist(), np.frombuffer(r.df, np.int32).tolist(), strict=True))
        assert seen == sorted((n, df[x]) for x, n in sets[k].items())


def test_samples_estimate_similarity():
    rng = np.random.default_rng(4)
    h = np.sort(rng.choice(1 << 50, 900, replace=False)).astype(np.uint64)
    w = rng.uniform(1, 8, 900)
    a, b = (h[:600], w[:600]), (h[100:], w[100:] * rng.choice([1, 1.5], 800))
    sa, sb = (near_duplicates.weighted_samples(x, y, np.array([0]))[0] for x, y in (a, b))
    true, seen = near_duplicates.weighted_jaccard(a, b), (sa == sb).mean()
    assert abs(true - seen) < 4 * np.sqrt(true * (1 - true) / near_duplicates.SAMPLES)
    assert near_duplicates.weighted_jaccard(a, a) == 1


def brute_embeddings(rows):
    ids = [r[0] for r in rows]
    links = Counter()
    pairs = []
    for i, (a, x, p) in enumerate(rows):
        for b, y, q in rows[:i]:
            ok = x is not None and y is not None and p is not None and p == q and len(x) == len(y)
            ok = ok and all(v is not None and np.isfinite(v) for v in [*x, *y]) and any(x) and any(y)
            if ok and np.dot(x, y) / (np.linalg.norm(x) * np.linalg.norm(y)) >= 0.98:
                links[a] += 1
                links[b] += 1
                pairs.append((a, b))
    roots = forest(ids, pairs)
    return {i: (links[i], roots[i], roots[i] == i) for i in ids}


@pytest.mark.parametrize("shard", [embedding_duplicates.SHARD, 20])
def test_embeddings_equal_brute_force(spark, shard):
    rng = np.random.default_rng(5)
    rows, k = [], 0
    for label in (0, 1, 2):
        for c in rng.normal(size=(12, 16)):
            for _ in range(8):
                rows.append((k, [float(v) for v in (c + 0.08 * rng.normal(size=16)).astype(np.float32)], label))
                k += 1
    one = rows[0][1]
    rows += [(k + j, one, 0) for j in range(40)] + [(k + 50, [2 * v for v in one], 0), (k + 51, one, None), (k + 52, None, 0), (k + 53, [0.0] * 16, 0), (k + 54, [float("nan")] + one[1:], 0), (k + 55, [None] + one[1:], 0), (k + 56, [], 0), (k + 57, one[:8], 0)]
    df = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<double>, label int, vector string")
    got = {r.vec_id: tuple(r)[1:] for r in embedding_duplicates.duplicates(df, shard=shard).collect()}
    assert got == brute_embeddings(rows)
    assert embedding_duplicates.duplicates(df.limit(0)).count() == 0


def test_ten_thousand_embeddings_with_planted_links(spark):
    """Groups of near copies, single pairs on both sides of the threshold, and noise: every link is found, none is added."""
    rng = np.random.default_rng(9)
    n, dim = 9000, 32
    x = rng.normal(size=(n, dim))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    away = rng.normal(size=(1000, dim))
    away -= (away * x[:1000]).sum(1)[:, None] * x[:1000]
    away /= np.linalg.norm(away, axis=1, keepdims=True)
    cos = rng.uniform(0.97, 0.99, 1000)[:, None]
    x = np.concatenate((x, cos * x[:1000] + np.sqrt(1 - cos**2) * away, x[2000] + 0.03 * rng.normal(size=(300, dim)))).astype(np.float32)
    label = rng.integers(0, 2, len(x))
    label[n : n + 1000], label[n + 1000 :] = label[:1000], label[2000]
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = np.concatenate([(u[k : k + 1000] @ u.T >= 0.98) & (label[k : k + 1000, None] == label) for k in range(0, len(u), 1000)])
    np.fill_diagonal(near, False)
    a, b = np.nonzero(np.tril(near))
    want = forest(range(len(x)), zip(a.tolist(), b.tolist(), strict=True))
    assert len(a) > 5000
    df = spark.createDataFrame([(k, v.tolist(), int(p)) for k, (v, p) in enumerate(zip(x, label, strict=True))], "vec_id long, embedding array<float>, label int").repartition(8)
    got = {r.vec_id: r for r in embedding_duplicates.duplicates(df, shard=700).collect()}
    assert {k: r.n_links for k, r in got.items()} == dict(enumerate(near.sum(1).tolist()))
    assert {k: r.component_id for k, r in got.items()} == want


def test_rows_that_repeat_a_vec_id(spark):
    one, other = [1.0, 0.0, 0.0], [0.0, 1.0, 0.0]
    rows = [(1, one, 0), (1, other, 0), (1, None, 0), (2, one, 0), (3, [0.0, 2.0, 0.0], 0), (4, other, 1), (None, one, 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = sorted((tuple(r) for r in embedding_duplicates.duplicates(df).collect()), key=str)
    assert got == sorted([(1, 1, 1, True), (1, 1, 1, True), (1, 0, 1, True), (2, 1, 1, False), (3, 1, 1, False), (4, 0, 4, True), (None, 0, None, True)], key=str)


def test_skipped_cells_hold_nothing_near():
    """The bounds of angles and middles never rule out a cell with a near point, and do rule out most cells of clustered points."""
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(12, 24))
    x = np.concatenate([c + 0.15 * rng.normal(size=(80, 24)) for c in centres])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    pivots = x[rng.choice(len(x), 16, replace=False)]
    cos = x @ pivots.T
    cell = np.argmax(cos, axis=1)
    angle = np.arccos(np.clip(cos, -1, 1))[np.arange(len(x)), cell]
    low, high = (np.array([f(angle[cell == c]) for c in range(16)]) for f in (min, max))
    between = np.sqrt(np.maximum(0, 2 - 2 * pivots @ pivots.T))
    to = embedding_duplicates._wanted(cos, between, cell, low, high, 0.98)
    i, j = np.nonzero(x @ x.T >= 0.98)
    assert to[i, cell[j]].all() and to.mean() < 0.5


def test_graph_search_finds_neighbours():
    x = np.random.default_rng(6).normal(size=(600, 24))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    g = embedding_duplicates.Graph(x)
    hits = 0
    for q in range(0, 600, 10):
        want = set(np.argsort(-(x @ x[q]))[:10].tolist())
        hits += len(want & {p for _, p in g.search(x[q], [g.entry], 64)[:10]})
    assert hits / 600 > 0.9


def test_licences(spark):
    mit = licences.TEMPLATES["MIT"]
    files = [
        (1, "repo/LICENSE", mit), (2, "repo/a/code.py", "# some code\nx = 1"), (3, "repo/a/b/COPYING.txt", "text\n" + licences.TEMPLATES["GPL-3.0"] + "\nmore"), (4, "repo/a/b/c/d.py", "y"),
        (5, "repo/a/own.py", "# " + licences.TEMPLATES["Apache-2.0"] + "\nz"), (6, "other/file", None), (7, None, mit), (8, "repo/a/b/e.py", "Released under the " * 3), (9, "LICENSE", ""),
    ]
    df = spark.createDataFrame([(*f, 1) for f in files], "file_id long, path string, text string, dir int")
    got = {r.file_id: (r.own_licence, r.licence, r.declared_in) for r in licences.scan(df).collect()}
    assert got == {
        1: ("MIT", "MIT", None), 2: (None, "MIT", "repo"), 3: ("GPL-3.0", "GPL-3.0", None), 4: (None, "GPL-3.0", "repo/a/b"), 5: ("Apache-2.0", "Apache-2.0", None),
        6: (None, None, None), 7: ("MIT", "MIT", None), 8: (None, "GPL-3.0", "repo/a/b"), 9: (None, None, None),
    }
    assert licences.scan(df.limit(0)).count() == 0


def test_licence_cosine_is_exact(spark):
    lines = ["Released under the MIT License.", "Released under the License.", "nothing of the kind"]
    df = spark.createDataFrame([(k, f"d/{k}", t) for k, t in enumerate(lines)], "file_id long, path string, text string")
    idf = near_duplicates.idf_table(near_duplicates.document_frequencies(df, licences.DF_BITS, shingle=1), len(lines))

    def vec(t):
        return near_duplicates.vector(t, idf, 1)

    t = vec(licences.TEMPLATES["MIT"])
    got = {r.file_id: r.own_score for r in licences.notices(df, threshold=0.3).collect()}
    for k, x in enumerate(map(vec, lines[:2])):
        _, i, j = np.intersect1d(x[0], t[0], return_indices=True)
        assert got[k] == pytest.approx((x[1][i] * t[1][j]).sum() / np.linalg.norm(x[1]) / np.linalg.norm(t[1]), rel=1e-5)


def test_licences_in_full_texts_and_headers(spark):
    full = {p.stem: p.read_text() for p in licences.TEXTS.glob("*.txt")}
    rng, files, want = random.Random(12), [], []

    def add(name, text):
        files.append((len(files), f"r{len(files)}/x", text))
        want.append(name)

    for name, text in full.items():
        add(name, "Copyright 2020 Someone and others\n\n" + text)
    for name, text in licences.HEADERS:
        w = text.split()
        add(name, words(rng, 60, 3000) + "\n" + "".join(f"# {' '.join(w[k : k + 9])}\n" for k in range(0, len(w), 9)) + words(rng, 300, 3000))
    for name, text in licences.TEMPLATES.items():
        add(name, f"Copyright 2020 X. {text} " + words(rng, 200, 3000))
    for _ in range(150):
        add(None, words(rng, 120, 3000))
    df = spark.createDataFrame(files, "file_id long, path string, text string")
    got = {r.file_id: r.own_licence for r in licences.notices(df).collect()}
    assert [got[k] for k in range(len(files))] == want


def test_best_stretch_equals_brute_force():
    rng = np.random.default_rng(6)
    for n, length in ((40, 7), (5, 9), (1, 1), (30, 30)):
        h = rng.integers(0, 9, n).astype(np.uint64)
        idf, t = rng.uniform(1, 3, 9), rng.uniform(0, 1, 9) * (np.arange(9) % 2)
        stretches = [np.bincount(h[k : k + length].astype(int), minlength=9) * idf for k in range(max(1, n - length + 1))]
        want = max((v * t).sum() / np.linalg.norm(v) for v in stretches)
        assert licences.best_stretch(h, idf[h.astype(int)], t[h.astype(int)], length) == pytest.approx(want)


def test_pages_text(spark):
    html = "<html><head><title>T</title><script>var t='</p>';</script></head><body><p>Released under<b> the</b> MIT License.</p><!-- x --><li>a</li></body>"
    df = spark.createDataFrame([(1, "HTTPS://Host.Example/en/5/?q=1#f", html), (2, None, None)], "page_id long, url string, html string")
    rows = {r.file_id: r for r in licences.of_pages(df).collect()}
    assert rows[1].path == "host.example/en/5" and "Released under the MIT License." in rows[1].text.split("\n") and rows[2].text is None


def test_revisits(spark):
    h = lambda **k: {a.replace("_", "-"): v for a, v in k.items()}
    rows = [
        (1, "http://A.com/x/?utm_source=1", 10, 200, h(etag='"1"', content_length="9", date="d1"), "p1", 9),
        (2, "https://a.com:443/x#f", 20, 304, h(etag='W/"1"', date="d2", content_length="0", expires="e"), None, None),
        (3, "a.com/x", 30, 200, h(last_modified="m3"), "p3", 3),
        (4, "a.com/x", 40, 304, h(last_modified="m3"), None, None),
        (5, "a.com/x", 41, 304, h(last_modified="other"), None, None),
        (6, "a.com/x", 42, 304, h(), None, None),
        (7, "a.com/x?b=2&a=1", 50, 304, h(etag='"1"'), None, None),
        (8, "a.com/x?a=1&b=2", 45, 200, h(etag='"2"'), "p8", 8),
        (9, None, 50, 304, h(etag='"1"'), None, None),
        (10, "a.com/y", 50, 200, None, "p10", 1),
        (11, "a.com/y", 50, 304, None, None, None),
        (12, "a.com/z", 1, 304, h(etag='"1"'), None, None),
        (13, "a.com/z", 2, 200, h(etag='"1"'), "p13", 1),
        (14, "a.com/z", 2, 404, h(etag='"1"'), None, 1),
    ]
    df = spark.createDataFrame([(*r, "x") for r in rows], "record_id long, url string, ts long, status int, headers map<string,string>, digest string, n_bytes long, source string")
    for parts in (1, 5):
        got = {r.record_id: r for r in revisits.resolve(df, parts).collect()}
        assert {k: (r.outcome, r.source_id, r.digest) for k, r in got.items()} == {
            2: ("resolved", 1, "p1"), 4: ("resolved", 3, "p3"), 5: ("mismatch", 3, None), 6: ("unverifiable", 3, None), 7: ("mismatch", 8, None),
            9: ("no_earlier", None, None), 11: ("unverifiable", 10, None), 12: ("no_earlier", None, None),
        }
        assert got[2].headers == {"etag": 'W/"1"', "content-length": "9", "date": "d2", "expires": "e"} and got[2].n_bytes == 9
    assert revisits.resolve(df.limit(0)).count() == 0


def test_one_url_over_many_ranges(spark):
    n = 3000
    df = spark.range(n).select(
        F.col("id").alias("record_id"), F.lit("a.com/hot").alias("url"), F.col("id").alias("ts"), F.when(F.col("id") % 500 == 3, 200).otherwise(304).alias("status"),
        F.create_map(F.lit("etag"), F.lit("t")).alias("headers"), F.col("id").cast("string").alias("digest"), F.lit(1).cast("long").alias("n_bytes"),
    )
    got = {r.record_id: r.source_id for r in revisits.resolve(df, 16).collect()}
    assert got == {k: (None if k < 3 else (k - 3) // 500 * 500 + 3) for k in range(n) if k % 500 != 3}
