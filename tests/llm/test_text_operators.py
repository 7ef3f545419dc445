import hashlib
import os
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from relinfer.llm import decontaminate, language, mixing, repeats, shared, substring_index, substring_trees, tokens
from relinfer.llm.shared import table_path

DOC = "doc_id long, text string, lang string, source string, n_chars long, path string"


def docs_of(spark, texts, ids=None):
    rows = [(i, t, None, f"s{k % 3}", None if t is None else len(t), "x") for k, (i, t) in enumerate(zip(ids or range(len(texts)), texts))]
    return spark.createDataFrame(rows, DOC)


def words(rng, n, vocabulary=500):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


def planted(seed, n=40):
    """Texts with shared passages, copies, edits, runs of one letter, nulls and empty ones."""
    rng = random.Random(seed)
    passage = [words(rng, 90, 5000) for _ in range(3)]
    out = []
    for k in range(n):
        t = words(rng, rng.randrange(5, 200), 5000)
        if k % 3 == 0:
            t = t[: len(t) // 2] + " " + passage[k % 2] + " " + t[len(t) // 2 :]
        if k % 7 == 0:
            t = t + " " + passage[2] + " " + passage[2]
        out.append(t)
    edited = out[3].split()
    edited[len(edited) // 2] = "changed"
    return [*out, out[0], out[0], " ".join(edited), "a" * 1500, "a" * 900, "é" * 450, None, "", "  \n ", "one"]


# ---- repeats


def removed_bytes(texts, window):
    count = {}
    raw = [(t or "").encode() for t in texts]
    for b in raw:
        for p in range(len(b) - window + 1):
            count[b[p : p + window]] = count.get(b[p : p + window], 0) + 1
    out = []
    for b in raw:
        gone = bytearray(len(b))
        for p in range(len(b) - window + 1):
            if count[b[p : p + window]] > 1:
                gone[p : p + window] = b"\1" * window
        spans = sum(1 for k in range(len(b)) if gone[k] and (k == 0 or not gone[k - 1]))
        out.append((len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone) if not g)).hexdigest()))
    return out


def removed_words(texts, window):
    seen, out = set(), []
    for t in texts:
        w = (t or "").encode().split()
        gone = [False] * len(w)
        for p in range(len(w) - window + 1):
            k = tuple(w[p : p + window])
            if k in seen:
                gone[p : p + window] = [True] * window
            seen.add(k)
        out.append((len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone) if not g)).hexdigest()))
    return out


@pytest.mark.parametrize("group_bytes", [1 << 20, 2000])
def test_repeats_equal_brute_force(spark, monkeypatch, group_bytes):
    monkeypatch.setattr(repeats, "GROUP_BYTES", group_bytes)  # the small one sends common anchors the way of very common ones
    texts = planted(1)
    df = docs_of(spark, texts)
    got = {r.doc_id: tuple(r)[1:] for r in substring_index.digest(df).collect()}
    assert [got[k] for k in range(len(texts))] == removed_bytes(texts, 400)
    got = {r.doc_id: tuple(r)[1:] for r in substring_trees.digest(df).collect()}
    assert [got[k] for k in range(len(texts))] == removed_words(texts, 20)


def test_repeats_on_odd_tables(spark):
    for f in (substring_index.digest, substring_trees.digest):
        assert f(docs_of(spark, [])).collect() == []
        assert f(docs_of(spark, [None, ""])).count() == 2
    twice = docs_of(spark, ["x y " * 200] * 2, [5, 5])
    assert [r.n_removed for r in substring_index.digest(twice).collect()] == [800, 800]  # copies of each other
    a, b = substring_trees.digest(docs_of(spark, [words(random.Random(4), 60)] * 2, [5, 5])).collect()
    assert a == b and a.n_removed == 0  # one document, given twice
    kept = {r.doc_id: r.text for r in substring_trees.clean(docs_of(spark, planted(2))).collect()}
    assert kept[46] is None and kept[40].split() == []


def test_run_index_statistics():
    rng = np.random.default_rng(0)
    for _ in range(20):
        pieces = [rng.integers(0, 3, rng.integers(1, 40)) for _ in range(4)]
        text, begin = repeats.joined(pieces, 256)
        got = np.concatenate(list(substring_index.RunIndex(text).matching_statistics()))
        for p in range(len(text)):
            best = 0
            for q in range(len(text)):
                n = 0
                while q != p and max(p, q) + n < len(text) and text[p + n] == text[q + n]:
                    n += 1
                best = max(best, n)
            assert got[p] == best


def parity_words():
    """Two different long words that any polynomial hash modulo a power of two takes for one."""
    bits = [bin(k).count("1") % 2 for k in range(1024)]
    return "".join("ab"[b] for b in bits), "".join("ba"[b] for b in bits)


def test_words_alike_in_polynomial_hashes_are_told_apart(spark):
    one, other = parity_words()
    rng = random.Random(8)
    w = words(rng, 23).split()
    texts = [" ".join([*w[:12], x, *w[12:]]) for x in (one, other)]
    df = docs_of(spark, texts)
    assert [r.n_removed for r in substring_trees.digest(df).collect()] == [0, 0]
    assert [r.n_removed for r in substring_trees.digest(docs_of(spark, [texts[0]] * 2)).orderBy("doc_id").collect()] == [0, 24]
    filler = "".join(rng.choice("xyz") for _ in range(150))
    strings = [f"{filler}{x[:512]}{filler}" for x in (one, other)]
    assert [tuple(r)[1:] for r in substring_index.digest(docs_of(spark, strings)).orderBy("doc_id").collect()] == removed_bytes(strings, 400)


def test_common_anchors_are_parted(spark, monkeypatch):
    """One passage in every document and much repetition: groups are split by longer and longer prefixes."""
    monkeypatch.setattr(repeats, "GROUP_BYTES", 600)
    rng = random.Random(14)
    passage = words(rng, 45, 9000)
    texts = [f"{words(rng, 15, 40)} {passage} {words(rng, 15, 40)}" for _ in range(40)] + ["go on " * k for k in range(30, 60)] + [passage * 2, passage.upper(), words(rng, 400, 3)]
    df = docs_of(spark, texts)
    got = {r.doc_id: tuple(r)[1:] for r in substring_index.digest(df).collect()}
    assert [got[k] for k in range(len(texts))] == removed_bytes(texts, 400)
    got = {r.doc_id: tuple(r)[1:] for r in substring_trees.digest(df).collect()}
    assert [got[k] for k in range(len(texts))] == removed_words(texts, 20)


def test_suffix_tree_nodes_and_maximal_repeats():
    rng = np.random.default_rng(1)
    for depth in (1, 2, 4):
        for _ in range(15):
            text, begin = repeats.joined([rng.integers(0, 3, rng.integers(1, 30)) for _ in range(4)], 3)
            t, n = text.tolist(), len(text)
            places = {}
            for p in range(n):
                for q in range(p + 1, n + 1):
                    places.setdefault(tuple(t[p:q]), []).append(p)
            after = lambda s: {tuple(t[p + len(s) : p + len(s) + 1]) for p in places[s]}
            before = lambda s: {tuple(t[p - 1 : p]) if p else None for p in places[s]}
            inner = {s: v for s, v in places.items() if len(s) >= depth and len(v) > 1 and len(after(s)) > 1}
            tree = substring_trees.SuffixTree(text, depth)
            got = {(d.depth, *sorted(tree.suffix[d.lo : d.hi].tolist())) for d in tree.nodes()}
            assert got == {(len(s), *v) for s, v in inner.items()}
            assert {(d, *v.tolist()) for d, v in tree.maximal_repeats()} == {(len(s), *v) for s, v in inner.items() if len(before(s)) > 1}
            leaves, node = tree.topmost()
            want = {tuple(v) for s, v in places.items() if len(s) == depth and len(v) > 1}
            assert {tuple(sorted(leaves[node == k].tolist())) for k in np.unique(node)} == want


# ---- decontamination


def brute_matches(text, items, window=13):
    d = decontaminate.words_of((text or "").encode())
    hit, names = set(), set()
    for i, t in items:
        w = decontaminate.words_of((t or "").encode())
        n = min(window, len(w))
        for s in range(len(w) - n + 1) if n else ():
            for p in range(len(d) - n + 1):
                if d[p : p + n] == w[s : s + n]:
                    hit.update(range(p, p + n))
                    names.add(str(i))
    return len(d), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), len(hit) > 0 and 20 * len(hit) >= len(d)


@pytest.mark.parametrize("block", [decontaminate.BLOCK_BYTES, 400])
def test_decontamination_equals_brute_force(spark, block):
    rng = random.Random(3)
    items = [(k, words(rng, n, 4000)) for k, n in enumerate([30, 14, 13, 12, 3, 1, 40])] + [(7, None), (8, "!!"), (9, "Été ÀB c"), (10, items_text := words(rng, 20, 4000)), (11, items_text)]
    texts = [words(rng, 100, 4000) for _ in range(8)] + [None, "", "w1"]
    texts += [texts[0] + ", " + items[0][1].upper() + "! " + texts[1], items[1][1].replace(" ", " - "), "x " + items[4][1] + " y", items[5][1], " ".join(items[6][1].split()[5:25]), items_text, "été àb C Été Àb C", "a b"]
    bench = spark.createDataFrame([(i, t, "z") for i, t in items], "item_id long, text string, doc_id string")
    got = {r.doc_id: tuple(r)[1:] for r in decontaminate.report(docs_of(spark, texts), bench, block_bytes=block).collect()}
    assert [got[k] for k in range(len(texts))] == [brute_matches(t, items) for t in texts]
    left = {r.doc_id for r in decontaminate.clean(docs_of(spark, texts), bench).collect()}
    assert left == {k for k in got if not got[k][4]}


@pytest.mark.parametrize("block", [decontaminate.BLOCK_BYTES, 200])
def test_decontamination_keeps_rows_apart(spark, block):
    """Rows that share an id or have none, copies of rows, and items without an id."""
    rng = random.Random(4)
    items = [(k if k % 2 else None, words(rng, 15, 4000)) for k in range(8)]
    clean, bad = words(rng, 60, 9000), f"{items[0][1]} {items[1][1]}"
    rows = [(1, clean), (1, bad), (1, clean), (None, bad), (None, clean), (None, clean), (2, items[3][1]), (2, items[3][1])]
    docs = docs_of(spark, [t for _, t in rows], [i for i, _ in rows])
    bench = spark.createDataFrame(items, "item_id long, text string")
    out = decontaminate.report(docs, bench, block_bytes=block).collect()
    assert sorted(((r.doc_id, r.n_words, r.n_hit, r.n_items, r.contaminated) for r in out), key=str) == sorted(
        [(1, 60, 0, 0, False)] * 2 + [(1, 30, 30, 2, True), (None, 30, 30, 2, True)] + [(None, 60, 0, 0, False)] * 2 + [(2, 15, 15, 1, True)] * 2, key=str
    )
    assert {r.items_sha256 for r in out if r.n_items == 2} == {hashlib.sha256(b"1").hexdigest()}
    left = decontaminate.clean(docs, bench, block_bytes=block)
    assert Counter((r.doc_id, r.text) for r in left.collect()) == Counter((i, t) for i, t in rows if t == clean)


def test_decontamination_on_empty_tables(spark):
    none = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.report(docs_of(spark, ["a b"]), none).first().contaminated is False
    assert decontaminate.report(docs_of(spark, []), none).count() == 0


# ---- language


def test_language(spark):
    rng = random.Random(5)
    stems = {"en": "the of and ing tion wh sh", "de": "der die und ung sch ch", "fr": "le la et eau oi que", "es": "el los y ción ado ll"}
    rows = []
    for k in range(400):
        lang = list(stems)[k % 4]
        rows.append((k, " ".join(rng.choice(stems[lang].split()) + rng.choice(stems[lang].split()) for _ in range(60)), lang, "s", 1, "x"))
    rows += [(1000, None, "en", "s", 0, "x"), (1001, "", None, "s", 0, "x"), (1002, "123 !!", "de", "s", 0, "x"), (1003, "der " * 50000, None, "s", 0, "x"), (1004, "ñ", "es", "s", 1, "x")]
    df = spark.createDataFrame(rows, DOC)
    got = {r.doc_id: r for r in language.identify(df).collect()}
    out = [got[r[0]].lang_pred == r[2] for r in rows[:400] if got[r[0]].held_out]
    assert len(out) > 50 and np.mean(out) > 0.95
    assert all(got[k].held_out == (zlib.crc32(str(k).encode()) % 4 == 2) for k in got)
    assert [got[k].lang_pred for k in (1000, 1001, 1002)] == ["und"] * 3 and got[1003].lang_pred == "de"
    assert all(0 <= r.score <= 1 for r in got.values())
    kept = language.accepted(df)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} == set(got) - {1000, 1001, 1002}
    assert {r.lang_pred for r in language.identify(df.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    assert language.identify(df.limit(0)).count() == 0
    unlabelled = df.withColumn("lang", F.lit(None).cast("string"))
    assert {r.doc_id for r in language.accepted(unlabelled).collect()} == set(got) - {1000, 1001, 1002}
    assert language.accepted(df.limit(0)).count() == 0
    again = df.unionByName(df.where("doc_id = 4").crossJoin(spark.range(3000)).drop("id"))
    assert np.mean([r.lang_pred == "en" for r in language.identify(again).where("held_out and doc_id < 400 and doc_id % 4 = 0").collect()]) > 0.95


def test_several_in_a_family():
    rng = np.random.default_rng(1)
    centres = rng.normal(size=(3, language.DIM))
    x = np.concatenate([c + 0.3 * rng.normal(size=(30, language.DIM)) for c in centres]).astype(np.float32)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    m = language.Pairwise.train(x, np.repeat(np.array(["a", "b", "c"], dtype=object), 30))
    best, sure = m.predict(x)
    assert (best == np.repeat([0, 1, 2], 30)).all() and (sure > 0.5).all()


# ---- mixing


def test_training_holds_its_sample_once(spark):
    """The driver keeps features as they travelled, in 16 bits, and 32 bits only of the two classes that it parts."""
    import tracemalloc

    rng = random.Random(5)
    rows = [(k, " ".join(rng.choice(w) for _ in range(60)), lang) for lang, w in {"en": ["the", "of", "and"], "ja": ["ka", "ne", "to"], "fi": ["ja", "on", "ei"], "hu": ["az", "egy", "nem"]}.items() for k in range(300)]
    df = spark.createDataFrame([(i, t, lang) for i, (_, t, lang) in enumerate(rows)], "doc_id long, text string, lang string")
    language.fit(df.limit(20))
    tracemalloc.start()
    model = language.fit(df)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    n = 4 * 225 * language.DIM
    assert peak < 2 * n + 2.2 * n + 10e6
    again = language.fit(df.repartition(7))
    assert (again.top.weights == model.top.weights).all()


def test_training_sample_travels_without_zeros(spark):
    """What the driver holds grows with the features that texts have; one row at a time is spread out to all columns."""
    import tracemalloc

    rng = random.Random(6)
    rows = [(k * 10 + j, " ".join(rng.choice(w) for _ in range(60)), lang) for k in range(300) for j, (lang, w) in enumerate({"en": ["the", "of", "and"], "de": ["der", "und", "ist"], "fi": ["ja", "on", "ei"]}.items())]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    language.fit(df.limit(20))
    tracemalloc.start()
    model = language.fit(df)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 3 * 225 * language.DIM
    assert model.top.classes == ["=fi", "germanic"] and model.inner[1].classes == ["de", "en"]


def test_sparse_training_equals_dense():
    rng = np.random.default_rng(4)
    x = (rng.random((80, 500)) * (rng.random((80, 500)) < 0.1)).astype(np.float16)
    x[7] = 0
    y = np.where(rng.random(80) < 0.5, 1.0, -1.0)
    rows = np.flatnonzero(rng.random(80) < 0.7)

    def dense(x, y, cost=8.0):
        w, alpha = np.zeros(x.shape[1] + 1), np.zeros(len(x))
        square, order = (x * x).sum(axis=1) + 1 + 0.5 / cost, np.random.default_rng(7)
        for _ in range(30):
            largest = 0.0
            for i in order.permutation(len(x)):
                slope = y[i] * (x[i] @ w[:-1] + w[-1]) - 1 + alpha[i] * 0.5 / cost
                if alpha[i] > 0 or slope < 0:
                    new = max(alpha[i] - slope / square[i], 0.0)
                    w += (new - alpha[i]) * y[i] * np.append(x[i], 1)
                    largest, alpha[i] = max(largest, abs(new - alpha[i])), new
            if largest < 1e-4:
                break
        return w

    sample = language.Sample.of(x)
    assert all((np.bincount(at, v, 500) == x[i]).all() for i in range(80) for at, v in [sample.row(i)])
    np.testing.assert_allclose(language.train_svm(sample, rows, y[rows]), dense(x[rows].astype(float), y[rows]), atol=1e-5)


def test_driver_gives_freed_native_memory_back(spark):
    """Memory that the JVM has freed between pieces still in use stays with its C library until trim()."""
    import psutil

    java = next(p for p in psutil.Process().children(recursive=True) if "SparkSubmit" in " ".join(p.cmdline()))
    held = [spark.sparkContext._jvm.java.util.zip.Deflater() for _ in range(400)]
    for k, d in enumerate(held):
        if k % 20:
            d.end()
    before = java.memory_info().rss
    shared.trim(spark)
    after = java.memory_info().rss
    for d in held[::20]:
        d.end()
    assert before - after > 20e6


def test_mixing(spark):
    rng = random.Random(8)
    rows = [(k, words(rng, rng.randrange(0, 40)), None, s, 1, "x") for k, s in enumerate(rng.choice(["a", "b", "B", None, "c"]) for _ in range(300))]
    rows += [(900, None, None, "null-text", 0, "x"), (901, words(rng, 3000), None, "long", 1, "x"), (5, "again a b", None, "a", 1, "x")]
    df = spark.createDataFrame(rows, DOC)
    got = mixing.mix(df).collect()
    assert len(got) == len(rows)
    size = {}
    for r in rows:
        size[r[3]] = size.get(r[3], 0) + len((r[1] or "").split())
    names = sorted((s for s in size if s is not None), key=lambda s: s.encode()) + [None]
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
    target, free, left = {}, set(names), 1.5 * sum(size.values())
    while True:  # shares again and again what sources at their limit leave
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        full = {s for s in free if share[s] >= 2 * size[s]}
        if not full:
            break
        target |= {s: 2 * size[s] for s in full}
        left -= sum(2 * size[s] for s in full)
        free -= full
        if not free:
            break
    target |= {s: share[s] for s in free}
    clash = df.select("*", *[F.lit(c).alias(c) for c in ("w_id", "_size", "_taken", "w", "size", "taken", "piece")])
    assert mixing.apply_mix(clash, mixing.mix(clash)).columns == clash.columns
    assert {r._size for r in mixing.apply_mix(clash, mixing.mix(clash)).collect()} == {"_size"}
    taken = {}
    for r in got:
        assert r.source_size == size[r.source] and r.target == pytest.approx(target[r.source]) and r.taken <= 2 * r.size
        taken[r.source] = taken.get(r.source, 0) + r.taken
    assert all(abs(taken[s] - target[s]) <= 1 for s in names)
    assert sorted(mixing.mix(df.repartition(7)).collect(), key=repr) == sorted(got, key=repr)
    mixed = mixing.apply_mix(df, mixing.mix(df))
    assert mixed.columns == df.columns
    sums = {r.source: r.n for r in mixed.groupBy("source").agg(F.sum(mixing.word_count(F.col("text"))).alias("n")).collect()}
    assert all(sums.get(s, 0) == taken[s] for s in names)
    assert mixing.mix(df.limit(0)).count() == 0


def test_mixing_without_ids(spark):
    rng = random.Random(9)
    rows = [(None if k % 3 == 0 else k, words(rng, rng.randrange(1, 40)), None, rng.choice(["a", "b", None]), 1, "x") for k in range(240)]
    rows += [(None, "one text many times", None, s, 1, "x") for s in ("a", "b", None) for _ in range(130)] + [(None, None, None, "a", 0, "x"), (None, "", None, "a", 0, "x")]
    df = spark.createDataFrame(rows, DOC)
    got = mixing.mix(df).collect()
    assert Counter((r.doc_id, r.source, r.size) for r in got) == Counter((r[0], r[3], len((r[1] or "").split())) for r in rows)
    taken, target = Counter(), {r.source: r.target for r in got}
    for r in got:
        taken[r.source] += r.taken
    assert all(abs(taken[s] - target[s]) <= 1 for s in target)
    mixed = mixing.apply_mix(df, mixing.mix(df.repartition(5)))
    sums = {r.source: r.n for r in mixed.groupBy("source").agg(F.sum(mixing.word_count(F.col("text"))).alias("n")).collect()}
    assert sums == taken


# ---- tokens


def test_blocks_round_trip():
    rng = np.random.default_rng(2)
    for top in (1, 200, 256, 70_000, 1 << 25, 1 << 32):
        for n in (0, 1, 2, 3, 4, 5, 999):
            ranks = rng.integers(0, top, n).astype(np.uint32)
            lengths = np.array([n // 2, n - n // 2], np.uint32)
            a, b = tokens.unpack(tokens.pack(ranks, lengths))
            assert (a == ranks).all() and (b == lengths).all()


def test_encoder_is_the_tokenizer():
    P = pytest.importorskip("relinfer._tokenizer_assets")
    from tokenizers import Tokenizer

    path = str(P.path("word_bpe_49k.json"))
    t, e = Tokenizer.from_file(path), tokens.Encoder(path)
    assert e.cuts
    rng = random.Random(6)
    signs = "abzA'Z019 .,<|>éÉßſİΣσ́ ñ×÷日ªʼn\x1c\n\tŉĲĳ's K\u0085\xa0"
    texts = ["".join(rng.choice(signs) for _ in range(50)) for _ in range(500)] + ["<|endoftext|>a.", "<|ENDOFTEXT|> x.", "don't WE'LL.. a. b,", "", " "]
    for x, ids in zip(texts, e.encode([x.encode() for x in texts])):
        assert np.frombuffer(ids, "<u4").tolist() == t.encode(x, add_special_tokens=False).ids
    e.known.size = 10  # forgetting changes nothing
    for x in texts[:50] * 2:
        assert np.frombuffer(e.encode([x.encode()])[0], "<u4").tolist() == t.encode(x, add_special_tokens=False).ids


def test_token_files(spark, monkeypatch):
    P = pytest.importorskip("relinfer._tokenizer_assets")
    from tokenizers import Tokenizer

    monkeypatch.setattr(tokens, "BLOCK_IDS", 50)
    path = str(P.path("word_bpe_49k.json"))
    t = Tokenizer.from_file(path)
    rng = random.Random(9)
    ids = rng.sample(range(-50, 1000), 60) + [7, 7]
    texts = [words(rng, rng.randrange(0, 30)) for _ in range(58)] + [None, "", "dup", "dup"]
    df = docs_of(spark, texts, ids)
    out = table_path(spark, "test-tokens")
    ranks = tokens.write(df, path, out, parts=5)
    assert (tokens.ranks(spark, out) == ranks).all()
    got = [tuple(r) for r in tokens.read(spark, out, with_ids=True).orderBy("start").collect()]
    assert got == [tuple(r) for r in tokens.read(spark, out, ranks, with_ids=True).orderBy("start").collect()]
    at, want = 0, []
    for i, x in sorted(zip(ids, texts), key=lambda r: r[0]):
        raw = np.array([*t.encode(x or "", add_special_tokens=False).ids, 1], "<u4").tobytes()
        want.append((i, at, len(raw) // 4, zlib.crc32(raw), bytearray(raw)))
        at += len(raw) // 4
    assert got == want
    none = table_path(spark, "test-tokens")
    tokens.write(df.limit(0), path, none)
    assert tokens.read(spark, none).count() == 0
    # one id, and none, for very many rows: they part, and their order holds
    many = docs_of(spark, [f"w{k}" for k in range(600)], [7] * 300 + [None] * 300)
    at = table_path(spark, "test-tokens")
    tokens.write(many, path, at, parts=6)
    rows = tokens.read(spark, at, with_ids=True).orderBy("start").collect()
    assert [r.doc_id for r in rows] == [None] * 300 + [7] * 300 and len({r.ids for r in rows[:300]}) == 300
    assert [r.start for r in rows] == np.cumsum([0] + [r.n_tokens for r in rows])[:-1].tolist()
    assert spark.read.parquet(f"{at}/blocks").select("part").distinct().count() > 3


def test_token_files_are_read_by_another_process(spark):
    """What was written is all that a reader needs."""
    import subprocess
    import sys

    P = pytest.importorskip("relinfer._tokenizer_assets")
    out = table_path(spark, "test-tokens")
    tokens.write(docs_of(spark, [words(random.Random(k), 20) for k in range(30)]), str(P.path("word_bpe_49k.json")), out)
    want = sorted(tuple(r) for r in tokens.read(spark, out).collect())
    code = (
        "import sys; from pyspark.sql import SparkSession; from relinfer.llm import tokens\n"
        "s = SparkSession.builder.master('local[1]').config('spark.ui.enabled', 'false').getOrCreate()\n"
        "print('ROWS', sorted(tuple(r) for r in tokens.read(s, sys.argv[1]).collect()))"
    )
    said = subprocess.run([sys.executable, "-c", code, out], capture_output=True, text=True, timeout=120, cwd=os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))))
    assert said.stdout.rpartition("ROWS ")[2].strip() == str(want), said.stderr[-500:]


def test_words_like_the_pattern():
    import re

    pattern = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    rng = random.Random(1)
    for _ in range(200):
        x = "".join(rng.choice("aZ9 .é日\n_'`{\x7f") for _ in range(20))
        low = "".join(c.lower() if "A" <= c <= "Z" else c for c in x)
        assert [w.decode() for w in decontaminate.words_of(x.encode())] == pattern.findall(low)
    assert pa is not None
