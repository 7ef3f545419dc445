"""Benchmark decontamination with suffix arrays of the training text.

Every Arrow batch of documents is a shard. Its words are hashed in numpy, and a suffix (a word position) enters the
shard's suffix array only if the words at its head can be a test window: their rolling hash is looked up in a small bit
table of all windows first, which spares the sort of text that no test item shares. The array is sorted by the text
itself, and each test suffix is searched in it by bisection. The longest verbatim match and its places follow from the
neighbours, and from them come the windows that occur, the words they cover and the items they belong to.

Test items come to the shards in blocks of a fixed size in bytes, so what is broadcast has a bound whatever the size of
the test set; with more than one block a row's results are merged by its id and its text, and rows that are alike in both
come out as often as they went in.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import BYTE_CODES, U64, Rolling, bounded_batches, cut, text_runs, without, word_bounds

#: Words in a window.
WINDOW = 13
#: Text bytes of test items that are broadcast at once.
BLOCK_BYTES = 16 << 20
#: Bits of the table that screens window hashes.
SCREEN_BITS = 24


def _word_bytes() -> np.ndarray:
    """Bytes of words: digits, letters and all beyond ASCII. Capitals count as their small letters."""
    w = np.zeros(256, bool)
    w[0x30:0x3A] = w[0x41:0x5B] = w[0x61:0x7B] = w[0x80:] = True
    return w


WORD_BYTES = _word_bytes()
SMALL = np.arange(256, dtype=np.uint8)
SMALL[0x41:0x5B] += 0x20
SMALL_BYTES = SMALL.tobytes()
SMALL_CODES = BYTE_CODES[SMALL]
_WORD = re.compile(rb"[0-9a-z\x80-\xff]+")


def words_of(text: bytes) -> list[bytes]:
    return _WORD.findall(text.translate(SMALL_BYTES))


@dataclass
class Tests:
    """A block of test items: their suffixes as texts, and the screens of window hashes by window length."""

    items: list[tuple[str | None, list[bytes]]]
    screens: dict[int, np.ndarray]

    @classmethod
    def build(cls, rows: list[tuple[str | None, str | None]], window: int) -> Tests:
        items = [(i, w) for i, t in rows if (w := words_of((t or "").encode()))]
        screens: dict[int, np.ndarray] = {}
        for _, w in items:
            n = min(window, len(w))
            joined = b" ".join(w)
            ends = np.cumsum([len(x) + 1 for x in w])
            h = Rolling(SMALL_CODES[np.frombuffer(joined, np.uint8)]).at(np.append(0, ends[:-1]), ends - 1)
            if n not in screens:
                screens[n] = np.zeros(1 << SCREEN_BITS, bool)
            screens[n][(Rolling(h).every(n) >> U64(64 - SCREEN_BITS)).astype(np.int64)] = True
        return cls(items, screens)


_OUT = "doc_id long, tag long, n_words long, items array<string>, starts array<int>, lengths array<int>"


class SuffixArray:
    """Sorted word suffixes of one shard, for search of test suffixes.

    Words are joined by a blank, the lowest byte in the text, so byte order is the order of word sequences.
    """

    def __init__(self, suffixes: list[tuple[bytes, int, int]]):
        """suffixes: (text from the word on, document, word position)."""
        suffixes.sort()
        self.keys = [s[0] for s in suffixes]
        self.places = [s[1:] for s in suffixes]

    def starting(self, words: bytes) -> list[tuple[int, int]]:
        """Places of all suffixes that begin with these words."""
        lo = bisect_left(self.keys, words)
        hi = bisect_left(self.keys, words + b"\xff" * 8, lo) if words else len(self.keys)
        edge = len(words)
        return [self.places[i] for i in range(lo, hi) if self.keys[i].startswith(words) and self.keys[i][edge : edge + 1] in (b"", b" ")]

    def longest(self, words: list[bytes]) -> int:
        """Number of leading words of the longest match of a test suffix with any suffix here."""
        text = b" ".join(words)
        at, best = bisect_left(self.keys, text), 0
        for k in self.keys[max(0, at - 1) : at + 1]:
            n = 0
            for a, b in zip(words, k.split(b" "), strict=False):
                if a != b:
                    break
                n += 1
            best = max(best, n)
        return best


def _scan(batch: pa.RecordBatch, tests: Tests, window: int) -> Iterator[tuple[int, int, list]]:
    """(row of the batch, its number of words, [(item, first word, number of words) that match])."""
    for run in text_runs(batch.column("text")):
        starts, ends, first = word_bounds(run, WORD_BYTES)
        h = Rolling(SMALL_CODES[run.buf]).at(starts, ends) if len(starts) else np.zeros(0, U64)
        rolled = Rolling(h)
        candidates: dict[int, set[int]] = {}
        for n, screen in tests.screens.items():
            if len(h) < n:
                continue
            at = np.flatnonzero(screen[(rolled.every(n) >> U64(64 - SCREEN_BITS)).astype(np.int64)])
            if not len(at):
                continue
            row = np.searchsorted(first, at, side="right") - 1
            fits = at + n <= first[row + 1]
            for r, p in zip(row[fits].tolist(), (at - first[row])[fits].tolist(), strict=True):
                candidates.setdefault(r, set()).add(p)
        hits: dict[int, list] = {}
        if candidates:
            longest_item = max(len(w) for _, w in tests.items)
            suffixes = []
            for r, places in candidates.items():
                words = words_of(run.raw(r))
                suffixes += [(b" ".join(words[p : p + longest_item]), r, p) for p in places]
            array = SuffixArray(suffixes)
            for item, w in tests.items:
                n = min(window, len(w))
                for s in range(len(w) - n + 1):
                    if array.longest(w[s:]) < n:
                        continue
                    for r, p in array.starting(b" ".join(w[s : s + n])):
                        hits.setdefault(r, []).append((item, p, n))
        for r in range(run.hi - run.lo):
            yield run.lo + r, int(first[r + 1] - first[r]), hits.get(r, [])


def matches(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES, finish: Callable | None = None, schema: str = _OUT) -> DataFrame:
    """Per row: doc_id, tag (a hash of the text), n_words and the windows of test items that occur in it (items, starts, lengths), side by side.

    finish: makes other rows, of this schema, from batches of those; it runs in the scan itself if there is one block.

    Null text has no words, an item without text or words never matches, an item without an id matches under a null name, an
    empty table on either side gives no match. Rows that repeat a doc_id, or have none, are rows of their own.
    """
    spark = docs.sparkSession
    bounded_batches(spark)
    tests = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text"))
    total = tests.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0
    blocks = max(1, -(-int(total) // block_bytes))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("tag"), "text")
    found = None
    for k in range(blocks):
        # a block's expected size is at most block_bytes; items of one block only are on the driver at a time
        part = tests if blocks == 1 else tests.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k)
        rows = [(r["item_id"], r["text"]) for r in part.collect()]
        shared = spark.sparkContext.broadcast(Tests.build(rows, window))

        def scan(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for b in batches:
                out = list(_scan(b, shared.value, window))
                ids = b.column("doc_id")
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.take(rows := pa.array([r for r, _, _ in out], pa.int64())),
                        b.column("tag").take(rows),
                        pa.array([n for _, n, _ in out], pa.int64()),
                        pa.array([[h[0] for h in hs] for _, _, hs in out], pa.list_(pa.string())),
                        pa.array([[h[1] for h in hs] for _, _, hs in out], pa.list_(pa.int32())),
                        pa.array([[h[2] for h in hs] for _, _, hs in out], pa.list_(pa.int32())),
                    ],
                    names=["doc_id", "tag", "n_words", "items", "starts", "lengths"],
                )

        if finish is not None and blocks == 1:
            step = lambda batches, scan=scan: finish(scan(batches))
        else:
            step = scan
        got = texts.mapInArrow(step, schema if step is not scan else _OUT)
        got = got if blocks == 1 else got.withColumn("test_block", F.lit(k))
        found = got if found is None else found.unionAll(got)
    if blocks > 1:
        lists = ("items", "starts", "lengths")
        # rows alike are counted before lists meet
        once = found.groupBy("doc_id", "tag", "test_block").agg(F.count("*").alias("copies"), F.first(F.struct("n_words", *lists)).alias("m"))
        flat = lambda c: F.flatten(F.transform("ms", lambda m: m[c])).alias(c)  # noqa: E731  bounded by one document's matches
        merged = once.groupBy("doc_id", "tag").agg(F.max("copies").alias("copies"), F.collect_list("m").alias("ms")).select("doc_id", "tag", "copies", F.col("ms")[0]["n_words"].alias("n_words"), *map(flat, lists))
        hundreds = merged.withColumn("hundred", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("copies") - 1) / 100))))
        every = hundreds.withColumn("nth", F.explode(F.sequence(F.lit(1).cast("long"), F.least(F.lit(100).cast("long"), F.col("copies") - F.col("hundred") * 100))))
        found = every.select("doc_id", "tag", "n_words", *lists)
        if finish is not None:
            found = found.mapInArrow(finish, schema)
    return found


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        n_hit, n_items, sha = [], [], []
        for items, starts, lengths in zip(*(b.column(c).to_pylist() for c in ("items", "starts", "lengths")), strict=True):
            covered: set[int] = set()
            for s, n in zip(starts, lengths, strict=True):
                covered.update(range(s, s + n))
            kinds = set(items)
            names = sorted((x for x in kinds if x is not None), key=lambda x: x.encode())
            n_hit.append(len(covered))
            n_items.append(len(kinds))
            sha.append(hashlib.sha256(",".join(names).encode()).hexdigest())
        words = b.column("n_words").to_pylist()
        bad = [h > 0 and 20 * h >= w for h, w in zip(n_hit, words, strict=True)]
        yield pa.RecordBatch.from_arrays(
            [b.column("doc_id"), b.column("tag"), b.column("n_words"), pa.array(n_hit, pa.int64()), pa.array(n_items, pa.int64()), pa.array(sha, pa.string()), pa.array(bad, pa.bool_())],
            names=["doc_id", "tag", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
        )


def _verdicts(docs: DataFrame, benchmark: DataFrame, window: int, block_bytes: int) -> DataFrame:
    return matches(docs, benchmark, window, block_bytes, _digest, "doc_id long, tag long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean")


def report(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Per row: doc_id, n_words, n_hit, n_items, items_sha256, contaminated (a twentieth of its words or more are hit).

    Items that have no id count as one item, and are left out of the digest.
    """
    return _verdicts(docs, benchmark, window, block_bytes).drop("tag")


def clean(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """docs without the contaminated rows; all columns are kept.

    Bad rows' ids and text hashes are written and taken out again; only text of rows that a screen of these tells moves.
    """
    bad = cut(_verdicts(docs, benchmark, window, block_bytes).where("contaminated").select(F.col("doc_id").alias("bad_id"), F.col("tag").alias("bad_tag")).distinct(), "contaminated")
    return without(docs, [F.col("doc_id").cast("long"), F.xxhash64("text")], bad)


SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                  '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                  '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(13, len(w)) AS n, array_to_string(w[i:i + least(13, len(w)) - 1], ' ') AS s
       FROM (SELECT item_id, w, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS i FROM b WHERE len(w) > 0)),
ns AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS s
       FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d CROSS JOIN ns WHERE len(w) >= n)),
hit AS (SELECT doc_id, item_id, i, dw.n FROM dw JOIN bw ON dw.s = bw.s AND dw.n = bw.n),
cover AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM hit) GROUP BY doc_id),
names AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS s
          FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit > 0 AND 20 * n_hit >= len(w), false) AS contaminated
FROM d LEFT JOIN cover USING (doc_id) LEFT JOIN names USING (doc_id)
"""
