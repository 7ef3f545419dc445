"""Language identification by hierarchy: first the family, then one-versus-one linear support vector machines inside it.

Features of a text are hashed counts of its byte 1- to 3-grams and of its whole words (ASCII capitals as small letters),
square-rooted and scaled to length one. Both levels are linear SVMs trained by dual coordinate descent on the driver from
a bounded sample of labelled rows; a prediction reads the whole text and nothing else.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .decontaminate import SMALL_CODES, WORD_BYTES
from .shared import U64, Rolling, Texts, bounded_batches, text_runs, tidy, trim, word_bounds

#: Families of closely related languages; a language that none lists is a family of its own.
FAMILIES = {
    "germanic": ("en", "de", "nl", "sv", "da", "no", "af", "is"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca", "gl"),
    "slavic": ("ru", "uk", "pl", "cs", "sk", "bg", "sr", "hr", "sl"),
}
#: Labelled rows that training may use for each language.
SAMPLE_PER_LANGUAGE = 400
#: Bits of the hash space of byte n-grams and of words.
BITS = 12
DIM = 2 << BITS
UNKNOWN = "und"
#: Texts whose features are held at once (8192 numbers each, some times over).
RUN_ROWS = 192


def features(t: Texts) -> np.ndarray:
    """One row of unit length for each text of a run (a text with no features: zeros)."""
    n = t.hi - t.lo
    out = np.zeros(n * DIM, np.float32)
    row = np.repeat(np.arange(n, dtype=np.int64) * DIM, np.diff(t.off))
    shift = U64(64 - BITS)
    symbols = SMALL_CODES[t.buf]
    rolled = Rolling(symbols)
    for order in (1, 2, 3):
        h = (rolled.every(order) >> shift).astype(np.int64)
        inside = row[: len(h)] == row[order - 1 :]
        out += np.bincount((h + row[: len(h)])[inside], minlength=n * DIM).astype(np.float32)
    starts, ends, first = word_bounds(t, WORD_BYTES)
    if len(starts):
        h = (rolled.at(starts, ends) >> shift).astype(np.int64) + (1 << BITS)
        out += 4 * np.bincount(h + np.repeat(np.arange(n, dtype=np.int64) * DIM, np.diff(first)), minlength=n * DIM).astype(np.float32)
    x = np.sqrt(out, out=out).reshape(n, DIM)
    size = np.sqrt(np.einsum("ij,ij->i", x, x))
    x /= np.where(size > 0, size, 1)[:, None]
    return x


_ASCII_LETTERS = np.zeros(256, bool)
_ASCII_LETTERS[0x41:0x5B] = _ASCII_LETTERS[0x61:0x7B] = True


def has_letter(t: Texts) -> np.ndarray:
    """Whether each text of a run has a letter of any script."""
    seen = np.zeros(len(t.buf) + 1, np.int64)
    np.cumsum(_ASCII_LETTERS[t.buf], out=seen[1:])
    found = seen[t.off[1:]] > seen[t.off[:-1]]
    for i in np.flatnonzero(~found):
        found[i] = any(c.isalpha() for c in t.raw(i).decode("utf-8", "replace"))
    return found


@dataclass
class Sample:
    """Rows of features without their zeros: row i has value[begin[i]:begin[i + 1]] in the columns `at`, of `width`."""

    at: np.ndarray
    value: np.ndarray
    begin: np.ndarray
    width: int = DIM

    @classmethod
    def of(cls, x: np.ndarray) -> Sample:
        row, at = np.nonzero(x)
        return cls(at.astype(np.uint16), x[row, at], np.searchsorted(row, np.arange(len(x) + 1)), x.shape[1])

    def row(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        lo, hi = self.begin[i], self.begin[i + 1]
        return self.at[lo:hi], self.value[lo:hi].astype(np.float32)


def train_svm(x: Sample, rows: np.ndarray, y: np.ndarray, cost: float = 8.0, epochs: int = 30, seed: int = 7) -> np.ndarray:
    """Weights (bias last) of a linear SVM with squared hinge loss over these rows of a sample; y is -1 or 1. One row at a time is spread out."""
    n, d = len(rows), x.width
    w, alpha = np.zeros(d + 1), np.zeros(n)
    square, one = np.empty(n, np.float32), np.zeros((1, d), np.float32)
    for i, r in enumerate(rows):
        at, v = x.row(r)
        one[0, at] = v
        square[i] = np.einsum("ij,ij->i", one, one)[0]
        one[0, at] = 0
    square = square + 1 + 0.5 / cost
    wide = np.zeros(d)
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        largest = 0.0
        for i in rng.permutation(n):
            at, v = x.row(rows[i])
            wide[at] = v
            slope = y[i] * (wide @ w[:-1] + w[-1]) - 1 + alpha[i] * 0.5 / cost
            wide[at] = 0
            if alpha[i] > 0 or slope < 0:
                new = max(alpha[i] - slope / square[i], 0.0)
                step = (new - alpha[i]) * y[i]
                w[at] += step * v
                w[-1] += step
                largest = max(largest, abs(step))
                alpha[i] = new
        if largest < 1e-4:
            break
    return w


@dataclass
class Pairwise:
    """One-versus-one machines over some classes. A class wins by its number of won duels, then by the sum of its margins."""

    classes: list[str]
    weights: np.ndarray = field(default_factory=lambda: np.zeros((0, DIM + 1), np.float32))

    @classmethod
    def train(cls, x: np.ndarray | Sample, labels: np.ndarray, among: np.ndarray | None = None) -> Pairwise:
        """labels: of each row of x; among: the rows to learn from, or None for all."""
        x = x if isinstance(x, Sample) else Sample.of(x)
        among = np.arange(len(labels)) if among is None else among
        classes = sorted(set(labels[among].tolist()))
        rows = []
        for a, b in combinations(classes, 2):
            of = among[(labels[among] == a) | (labels[among] == b)]
            rows.append(train_svm(x, of, np.where(labels[of] == a, 1.0, -1.0)))
        return cls(classes, np.array(rows, np.float32).reshape(len(rows), DIM + 1))

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(index of the class, its confidence between 0 and 1)."""
        n = len(x)
        if len(self.classes) == 1:
            return np.zeros(n, np.int64), np.ones(n)
        margin = x @ self.weights[:, :-1].T + self.weights[:, -1]
        votes, sums = np.zeros((n, len(self.classes))), np.zeros((n, len(self.classes)))
        worst = np.full((n, len(self.classes)), np.inf)
        for k, (a, b) in enumerate(combinations(range(len(self.classes)), 2)):
            for c, m in ((a, margin[:, k]), (b, -margin[:, k])):
                votes[:, c] += m > 0
                sums[:, c] += np.tanh(m)
                worst[:, c] = np.minimum(worst[:, c], m)
        best = np.argmax(votes + sums / (4 * len(self.classes)), axis=1)
        return best, 1 / (1 + np.exp(-4 * np.clip(worst[np.arange(n), best], -15, 15)))


@dataclass
class Model:
    top: Pairwise
    inner: list[Pairwise]

    @classmethod
    def train(cls, x: Sample, langs: list[str], families: dict[str, tuple[str, ...]]) -> Model:
        of = {lang: f for f, members in families.items() for lang in members}
        lang = np.array(langs, dtype=object)
        family = np.array([of.get(v, f"={v}") for v in langs], dtype=object)
        top = Pairwise.train(x, family)
        return cls(top, [Pairwise.train(x, lang, np.flatnonzero(family == f)) for f in top.classes])

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        family, sure = self.top.predict(x)
        names, score = np.empty(len(x), dtype=object), np.zeros(len(x))
        for k, inner in enumerate(self.inner):
            at = np.flatnonzero(family == k)
            if len(at):
                c, s = inner.predict(x[at])
                names[at] = np.array(inner.classes, dtype=object)[c]
                score[at] = sure[at] * s
        return names, score


def held_out(doc_id: Column) -> Column:
    """Whether a document is kept out of training: crc32 of its id as text, modulo 4, is 2."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(True))


def fit(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE, families: dict[str, tuple[str, ...]] | None = None) -> Model | None:
    """Trains on at most per_language rows of each language that are not held out; None if there is none to learn from.

    The sample is those rows whose id and text hash lowest among a share of the table that holds twice as many distinct rows on
    average; a row that repeats counts once.
    """
    bounded_batches(docs.sparkSession)
    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    chance = F.xxhash64("doc_id", "text", F.lit("language"))
    counts = labelled.groupBy("lang").agg(F.approx_count_distinct(chance).alias("n")).collect()  # a row for each language
    if not counts:
        return None
    wanted = F.lit(False)
    for r in counts:
        below = int(min(1.0, 2 * per_language / max(1, r["n"])) * (1 << 64)) - (1 << 63)
        wanted = wanted | ((F.col("lang") == r["lang"]) & (chance <= F.lit(min(below, (1 << 63) - 1))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t in text_runs(b.column("text"), rows=RUN_ROWS):
                x = Sample.of(features(t).astype(np.float16))
                part = b.slice(t.lo, t.hi - t.lo)
                at, value = ([c[i:j].tobytes() for i, j in zip(x.begin[:-1], x.begin[1:], strict=True)] for c in (x.at, x.value))
                yield pa.RecordBatch.from_arrays([part.column("lang"), part.column("chance"), pa.array(at, pa.binary()), pa.array(value, pa.binary())], names=["lang", "chance", "at", "value"])

    some = labelled.where(wanted).groupBy("lang", chance.alias("chance")).agg(F.first("text").alias("text"))
    # a language's rows are twice as many as wanted, so one task can rank them
    some = some.withColumn("nth", F.row_number().over(Window.partitionBy("lang").orderBy("chance"))).where(F.col("nth") <= per_language)
    x, langs = _sample(some.select("lang", "text", "chance").mapInArrow(run, "lang string, chance long, at binary, value binary").toArrow())
    tidy()
    trim(docs.sparkSession)
    model = Model.train(x, langs, families or FAMILIES)
    del x
    tidy()
    return model


def _sample(got: pa.Table) -> tuple[Sample, list[str]]:
    """Features, in 16 bits and without zeros as they travelled, and languages of a sample, in an order that reruns share: the driver holds them once."""
    langs, chance = got.column("lang").to_pylist(), got.column("chance").to_pylist()
    order = sorted(range(len(langs)), key=lambda i: (langs[i], chance[i]))
    at, value = got.column("at"), got.column("value")
    size = np.array([len(at[i].as_buffer()) // 2 for i in order], np.int64)
    begin = np.append(0, np.cumsum(size))
    x = Sample(np.empty(begin[-1], np.uint16), np.empty(begin[-1], np.float16), begin)
    for i, lo, hi in zip(order, begin[:-1], begin[1:], strict=True):
        x.at[lo:hi] = np.frombuffer(at[i].as_buffer(), np.uint16)
        x.value[lo:hi] = np.frombuffer(value[i].as_buffer(), np.float16)
    return x, [langs[i] for i in order]


def predict(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, lang_pred, score. Text that is null or has no letter, or any text where no language could be learned: und, 0."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t in text_runs(b.column("text"), rows=RUN_ROWS):
                n = t.hi - t.lo
                lang, score = np.full(n, UNKNOWN, dtype=object), np.zeros(n)
                if shared.value is not None and len(at := np.flatnonzero(has_letter(t))):
                    names, sure = shared.value.predict(features(t)[at])
                    lang[at], score[at] = names, sure
                yield pa.RecordBatch.from_arrays(
                    [b.column("doc_id").slice(t.lo, n), pa.array(lang.tolist(), pa.string()), pa.array(score, pa.float64())], names=["doc_id", "lang_pred", "score"]
                )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def identify(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE) -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score. Learns from docs itself, without the held-out rows."""
    out = predict(docs, fit(docs, per_language))
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def accepted(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE) -> DataFrame:
    """docs without those whose language is undetermined; all columns stay. The check is made row by row, without a join.

    Where no row has a label, no language can be told from another: then only rows without a letter go.
    """
    model = fit(docs, per_language)
    schema, names = docs.schema, docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t in text_runs(b.column("text"), rows=RUN_ROWS):
                ok = has_letter(t)
                if shared.value is not None:
                    ok &= shared.value.predict(features(t))[0] != UNKNOWN
                yield pa.RecordBatch.from_arrays(b.slice(t.lo, t.hi - t.lo).filter(pa.array(ok)).columns, names=names)
        tidy()

    shared = docs.sparkSession.sparkContext.broadcast(model)
    return docs.mapInArrow(run, schema)
