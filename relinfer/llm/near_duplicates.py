"""Near-duplicate documents: consistent weighted sampling over TF-IDF word shingles, banded, verified by weighted Jaccard.

1. Document frequencies are counted for every shingle hash by itself. Texts are packed into blocks; each block sends its
   distinct shingle hashes, with their counts, to ranges of the hash space (about 4 million entries each, so their number grows with
   the corpus), and gets back how many documents of the corpus have them. No table of all shingles is held anywhere.
2. Each document's shingles get the weight tf * idf, and beside it tf alone: in a group of many copies the shared shingles are
   common by that very fact, so idf makes each edit weigh the more the larger the group and the corpus are. Of either kind 56
   improved consistent weighted samples (Ioffe) are drawn from fixed tables of random variates, and 14 bands of 4 samples are
   the keys of its candidates.
3. Documents with equal weighted shingles form a class; from here on one row stands for a class, however large.
4. Candidates: in each band's bucket all classes are compared with the lowest one first, in a large bucket also with three
   others, which hashes pick: the lowest may be far from a group that is close in itself. What links falls into components;
   then only pairs of a bucket in different components are left to compare, a large bucket in parts by several tasks. A group
   of copies so costs its size, no square.
5. A first pair that agrees in too few samples is left out (at similarity 0.8 that is five standard deviations off). The pairs
   across components are screened by total weights, which bound the similarity, and by the 256 lowest ranked elements of either
   set (exponential ranks by weight), whose estimate is four standard deviations off; where these are all elements of both, only
   weights are rounded, and pairs just below the threshold are told from links here. A pair is screened by the kind of weight
   whose band it meets in. Every other pair is verified from all shingles: it is linked if its exact weighted Jaccard reaches
   the threshold by tf * idf or by tf. Verified links give the components.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import components
from .decontaminate import SMALL, WORD_BYTES
from .shared import U64, Rolling, Texts, bounded_batches, codes, concerned, cut, mix, table_path, text_runs, tidy, without, word_bounds, word_codes

SHINGLE = 5
THRESHOLD = 0.8
BANDS, BAND_ROWS = 14, 4
SAMPLES = BANDS * BAND_ROWS
#: Samples in which a pair must agree to be verified.
AGREE = 30
#: The same across components, lowest ranked elements that are compared, and the least similarity that they may suggest: by
#: estimate, and where they are all elements, so that only weights are rounded.
AGREE_ACROSS, HEAD, HEAD_LEAST, WHOLE_LEAST = 33, 256, 0.68, 0.794
#: Elements that a difference from an anchor keeps: mostly all of them, so that its pairs need no estimate.
DIFFERENT = 1024
#: Columns that hold four bits of each sample (of weights tf * idf; of weights tf), and a long in which every fourth bit is set.
SAMPLED, PLAIN, _EACH_FOURTH = ("s1", "s2", "s3", "s4"), ("p1", "p2", "p3", "p4"), 0x1111111111111111
#: Weights in steps, from the lightest (the idf of a shingle that all documents have is ln 2) to 28, and their bits in an element's id.
LIGHTEST, STEP, STEP_BITS = 0.69, 1.00363, 10
#: Bits of a table of hashed document frequencies, for small vocabularies.
DF_BITS = 20
#: Bytes of text in one block, entries in one range of hashes that is counted at once, and shingles in one vectorised step.
BLOCK_BYTES, RANGE_ENTRIES, STEP_SHINGLES = 1 << 20, 1 << 22, 1 << 17
#: Counters in one piece of that table, as it travels.
_PIECE = 1 << 12
#: Bits of a shingle's hash that are kept, and rows of a run (their product fills 64 bits).
_KEEP, _ROWS = 50, 1 << 14
#: Members that one group of verification holds beside its centre.
_STAR = 256
#: Classes of one bucket that a task compares with the whole bucket.
_DEAL = 512
#: Classes of a bucket beyond which it has several centres and an anchor, and how many centres more.
_CROWD, _MORE = 64, 3

_TABLE = 1 << 16
_rng = np.random.default_rng(20)
_R = -np.log(_rng.random(_TABLE) * _rng.random(_TABLE)).astype(np.float32)
_LN_C = np.log(-np.log(_rng.random(_TABLE) * _rng.random(_TABLE))).astype(np.float32)
_BETA = _rng.random(_TABLE).astype(np.float32)
_FLIP, _FACTOR = codes(SAMPLES, 101), codes(SAMPLES, 202) | U64(1)


def shingles(t: Texts, shingle: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, shingle hash, times it occurs in the row), sorted by row and hash. A text of fewer words, but not none, is one shingle."""
    starts, ends, first = word_bounds(t, WORD_BYTES)
    if not len(starts):
        z = np.zeros(0, np.int64)
        return z, z.astype(U64), z
    words = Rolling(word_codes(SMALL[t.buf], starts, ends))
    h = words.every(shingle)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    inside = row[: len(h)] == row[shingle - 1 :] if len(h) else np.zeros(0, bool)
    short = np.flatnonzero((np.diff(first) > 0) & (np.diff(first) < shingle))
    keys = (row[: len(h)][inside].astype(U64) << U64(_KEEP)) | (h[inside] >> U64(64 - _KEEP))
    if len(short):
        keys = np.concatenate((keys, (short.astype(U64) << U64(_KEEP)) | (words.at(first[short], first[short + 1]) >> U64(64 - _KEEP))))
    keys, times = np.unique(keys, return_counts=True)
    return (keys >> U64(_KEEP)).astype(np.int64), keys & U64((1 << _KEEP) - 1), times


def document_frequencies(docs: DataFrame, bits: int = DF_BITS, shingle: int = SHINGLE) -> np.ndarray:
    """Hashed counters: for each value of a shingle hash's upper bits, the number of (document, shingle) pairs in the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << bits, np.int64)
        for b in batches:
            for t in text_runs(b.column("text"), rows=_ROWS):
                total += np.bincount((shingles(t, shingle)[1] >> U64(_KEEP - bits)).astype(np.int64), minlength=1 << bits)
        pieces = total.reshape(-1, min(_PIECE, 1 << bits))
        used = np.flatnonzero(pieces.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array([zlib.compress(pieces[i].tobytes(), 1) for i in used], pa.binary())], names=["piece", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for i, c in zip(b.column("piece").to_pylist(), b.column("counts").to_pylist(), strict=True):
                c = np.frombuffer(zlib.decompress(c), np.int64)
                sums[i] = sums[i] + c if i in sums else c
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([zlib.compress(v.tobytes(), 1) for v in sums.values()], pa.binary())], names=["piece", "counts"])

    bounded_batches(docs.sparkSession)
    kind = "piece int, counts binary"
    got = docs.select("text").mapInArrow(run, kind).repartition("piece").mapInArrow(add, kind).collect()  # at most 2^bits counters
    out = np.zeros((max(1, (1 << bits) // _PIECE), min(_PIECE, 1 << bits)), np.int64)
    for r in got:
        out[r["piece"]] = np.frombuffer(zlib.decompress(r["counts"]), np.int64)
    return out.reshape(-1)


def idf_table(frequencies: np.ndarray, documents: int) -> np.ndarray:
    return np.log1p(documents / np.maximum(frequencies, 1)).astype(np.float32)


def weights(h: np.ndarray, times: np.ndarray, idf: np.ndarray) -> np.ndarray:
    bits = len(idf).bit_length() - 1
    return times * idf[(h >> U64(_KEEP - bits)).astype(np.int64)]


def weighted_samples(h: np.ndarray, w: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """Samples of sets that stand one after another: set i has elements begin[i] up to begin[i + 1] (none is empty). 64-bit, one row a set.

    For each element a quantised log weight t = floor(ln w / r + beta) and a hash value ln a = ln c - r (t - beta + 1) are
    drawn, with r and c from Gamma(2, 1) and beta uniform; the sample is the element of the least value together with t.
    """
    ln_w = np.log(w).astype(np.float32)
    size = np.diff(np.append(begin, len(h)))
    out = np.empty((len(begin), SAMPLES), U64)
    for k in range(SAMPLES):
        x = (h ^ _FLIP[k]) * _FACTOR[k]
        r = _R[(x >> U64(48)).astype(np.int64)]
        beta = _BETA[(x >> U64(32)).astype(np.uint16)]
        t = np.floor(ln_w / r + beta)
        a = _LN_C[(x >> U64(16)).astype(np.uint16)] - r * (t - beta + 1)
        least = np.minimum.reduceat(a, begin)
        hit = np.flatnonzero(a == np.repeat(least, size))
        at = hit[np.searchsorted(hit, begin)]
        out[:, k] = mix(h[at] * U64(0x2545F4914F6CDD1D) + t[at].astype(np.int64).view(U64))
    return out


def blocks(docs: DataFrame) -> DataFrame:
    """Texts in blocks, compressed: block, size (bytes of text), ids and tags (text hashes) of its documents, off (where their texts begin), text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t in text_runs(b.column("text"), limit=BLOCK_BYTES, rows=_ROWS):
                n = t.hi - t.lo
                one = lambda c, t=t, n=n, b=b: pa.ListArray.from_arrays(pa.array([0, n], pa.int32()), pa.concat_arrays([b.column(c).slice(t.lo, n)]))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([uuid.uuid4().int >> 65], pa.int64()),
                        pa.array([len(t.buf)], pa.int64()),
                        one("doc_id"),
                        one("tag"),
                        pa.array([t.off.tobytes()], pa.binary()),
                        pa.array([pa.compress(t.buf.tobytes(), "zstd", asbytes=True)], pa.binary()),
                    ],
                    names=["block", "size", "ids", "tags", "off", "text"],
                )

    return tagged(docs).mapInArrow(run, "block long, size long, ids array<long>, tags array<long>, off binary, text binary")


def tagged(docs: DataFrame) -> DataFrame:
    """doc_id, tag and text of documents with a text; rows that share an id but not the text differ in tag."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("tag"), "text").where(F.col("text").isNotNull())


def _unpacked(size: int, off: bytes, text: bytes) -> Texts:
    at = np.frombuffer(off, np.int64)
    return Texts(np.frombuffer(pa.decompress(text, size, "zstd"), np.uint8) if size else np.zeros(0, np.uint8), at, 0, len(at) - 1)


def _thin(h: np.ndarray, base: int) -> bytes:
    """Ascending hashes from base on as differences, each in as many bytes as the largest needs; that number comes first."""
    d = np.diff(h, prepend=U64(base))
    k = max(1, (int(d.max()).bit_length() + 7) // 8)
    return bytes([k]) + d.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :k].tobytes()


def _full(thin: bytes, base: int) -> np.ndarray:
    d = np.frombuffer(thin, np.uint8, offset=1).reshape(-1, thin[0])
    wide = np.zeros((len(d), 8), np.uint8)
    wide[:, : thin[0]] = d
    return np.cumsum(wide.view("<u8").reshape(-1).astype(U64), dtype=U64) + U64(base)


def block_frequencies(laid: DataFrame, entries: int, shingle: int) -> DataFrame:
    """block, df: the document frequencies of each block's distinct hashes in their order, a list of (range, counts)."""
    bits = max(0, (max(1, entries // RANGE_ENTRIES) - 1).bit_length())
    base = lambda part: int(part) << (_KEEP - bits)

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for block, *packed in zip(*(b.column(c).to_pylist() for c in ("block", "size", "off", "text")), strict=True):
                distinct, here = np.unique(shingles(_unpacked(*packed), shingle)[1], return_counts=True)
                if not len(distinct):
                    continue
                part = (distinct >> U64(_KEEP - bits)).astype(np.int64)
                at = np.append(np.flatnonzero(np.append(True, part[1:] != part[:-1])), len(part))
                cols = [[of(part[i], i, j) for i, j in zip(at[:-1], at[1:], strict=True)] for of in (lambda p, i, j, d=distinct: _thin(d[i:j], base(p)), lambda _, i, j, x=here.astype(np.int32): x[i:j].tobytes())]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([block] * (len(at) - 1), pa.int64()), pa.array(part[at[:-1]]), *[pa.array(c, pa.binary()) for c in cols]], names=["block", "part", "h", "here"]
                )
        tidy()

    def count(table: pa.Table) -> pa.Table:
        pieces = [_full(x, base(p)) for x, p in zip(table.column("h").to_pylist(), table.column("part").to_pylist(), strict=True)]
        h, here = np.concatenate(pieces), np.frombuffer(b"".join(table.column("here").to_pylist()), np.int32)
        _, at = np.unique(h, return_inverse=True)
        df = np.bincount(at, here)[at].astype(np.int32)
        ends = np.cumsum([len(x) for x in pieces])
        return pa.table({"block": table.column("block"), "part": table.column("part"), "df": pa.array([x.tobytes() for x in np.split(df, ends[:-1])], pa.binary())})

    sent = laid.select("block", "size", "off", "text").mapInArrow(split, "block long, part long, h binary, here binary")
    return sent.groupBy("part").applyInArrow(count, "block long, part long, df binary").groupBy("block").agg(F.sort_array(F.collect_list(F.struct("part", "df"))).alias("df"))


def _counted(docs: DataFrame, shingle: int) -> tuple[DataFrame, str]:
    """Blocks with the document frequencies of their distinct hashes, and the folder of the blocks, which the caller drops."""
    spark = docs.sparkSession
    path = table_path(spark, "near-blocks")
    # small row groups, so that as many tasks as texts need read the blocks
    blocks(docs).write.option("parquet.block.size", str(4 << 20)).parquet(path)
    laid = spark.read.parquet(path)
    # a word, and so a shingle, has some six bytes
    entries = (laid.agg(F.sum("size")).first()[0] or 0) // 6
    found = cut(block_frequencies(laid, entries, shingle), "near-frequencies", clean=True)
    return laid.join(found, "block").select("ids", "tags", "df", "size", "off", "text"), path


def _dropped(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def _block_sets(b: pa.RecordBatch, shingle: int) -> Iterator[tuple[pa.Array, pa.Array, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(doc_id, tag, where each document's entries end, hashes, occurrences, document frequencies) of each block's documents with words."""
    for ids, tags, df, *packed in zip(*(b.column(c) for c in ("ids", "tags", "df")), *(b.column(c).to_pylist() for c in ("size", "off", "text")), strict=True):
        row, h, times = shingles(_unpacked(*packed), shingle)
        ends = np.append(np.flatnonzero(row[1:] != row[:-1]) + 1, len(row))
        counts = np.frombuffer(b"".join(x["df"] for x in df.as_py()), np.int32)
        which = pa.array(row[ends - 1])
        yield ids.values.take(which), tags.values.take(which), ends, h, times, counts[np.unique(h, return_inverse=True)[1]]


def _packed(x: np.ndarray, ends: np.ndarray) -> pa.Array:
    """Numbers as one binary value for each document."""
    edge = np.append(0, ends).astype(np.int32) * x.itemsize
    return pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(edge.tobytes()), pa.py_buffer(x.tobytes())])


def frequencies(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """One row per document with an id and words: doc_id, h, times, df (its shingles' hashes, occurrences in it, and exact document frequencies over all rows of docs)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for ids, _, ends, h, times, df in _block_sets(b, shingle):
                yield pa.RecordBatch.from_arrays([ids, _packed(h, ends), _packed(times.astype(np.int32), ends), _packed(df, ends)], names=["doc_id", "h", "times", "df"])
        tidy()

    joined, path = _counted(docs, shingle)
    out = cut(joined.mapInArrow(run, "doc_id long, h binary, times binary, df binary").where("doc_id is not null"), "near-shingles", clean=True)
    _dropped(docs.sparkSession, path)
    return out


def _flat(column: pa.Array, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """A binary column's numbers one after another, and where each row's begin."""
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    return np.frombuffer(data, np.uint8)[off[0] : off[-1]].view(kind), (off - off[0]) // np.dtype(kind).itemsize


def _sets(b: pa.RecordBatch, n: int, shingle: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(first row, row behind the last, hashes, occurrences, idf, where each row begins) of runs of rows of weighed_texts() over n documents."""
    if not b.num_rows:
        return
    df, off = _flat(b.column("df"), np.int32)
    for t in text_runs(b.column("text"), limit=STEP_SHINGLES * 6, rows=_ROWS):
        _, h, times = shingles(t, shingle)
        yield t.lo, t.hi, h, times, idf_table(df[off[t.lo] : off[t.hi]], n), off[t.lo : t.hi] - off[t.lo]


_SKETCH = "doc_id long, tag long, df binary, sig1 long, sig2 long, bands array<long>, s1 long, s2 long, s3 long, s4 long, total double, p1 long, p2 long, p3 long, p4 long, plain double"


def sketches(docs: DataFrame, n: int, shingle: int = SHINGLE) -> DataFrame:
    """One row per document with an id and words, of n: doc_id, tag, df (of its shingles, in the order of their hashes), a signature
    of the weighted shingles, the keys of the bands (by tf * idf, then by tf), four bits of each sample (s1 to s4) and the total
    weight, by tf * idf, and the same by tf (p1 to p4, plain).

    Shingles themselves are not kept: they are eight bytes for each word, and come again from a text when they are needed.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for ids, tags, ends, h, times, df in _block_sets(b, shingle):
                if not len(h):
                    continue
                begin, k = np.append(0, ends[:-1]), len(ends)
                kinds = [(w, weighted_samples(h, w, begin)) for w in (times * idf_table(df, n), times)]
                element = mix(h * U64(0x9E3779B97F4A7C15) + times.astype(U64))
                sig1, sig2 = np.add.reduceat(element, begin), np.add.reduceat(mix(element ^ U64(0xA5A5A5A5A5A5A5A5)), begin)
                bands = np.stack([Rolling(s[:, i : i + BAND_ROWS].reshape(-1)).every(BAND_ROWS)[::BAND_ROWS] for _, s in kinds for i in range(0, SAMPLES, BAND_ROWS)], axis=1)
                of_kind = []
                for w, s in kinds:
                    four = (s & U64(15)) << (U64(4) * (np.arange(SAMPLES, dtype=U64) & U64(15)))
                    of_kind += [pa.array(four[:, i : i + 16].sum(axis=1, dtype=U64).view(np.int64)) for i in range(0, SAMPLES, 16)]
                    of_kind.append(pa.array(np.add.reduceat(w.astype(np.float64), begin)))
                yield pa.RecordBatch.from_arrays(
                    [
                        ids,
                        tags,
                        _packed(df, ends),
                        pa.array(sig1.view(np.int64)),
                        pa.array(sig2.view(np.int64)),
                        pa.ListArray.from_arrays(pa.array(np.arange(0, k * 2 * BANDS + 1, 2 * BANDS, dtype=np.int32)), pa.array(np.ascontiguousarray(bands).view(np.int64).reshape(-1))),
                        *of_kind,
                    ],
                    names=["doc_id", "tag", "df", "sig1", "sig2", "bands", *SAMPLED, "total", *PLAIN, "plain"],
                )
        tidy()

    joined, path = _counted(docs, shingle)
    out = cut(joined.mapInArrow(run, _SKETCH).where("doc_id is not null"), "near-sketches", clean=True)
    _dropped(docs.sparkSession, path)
    return out


def weighed_texts(docs: DataFrame, sketch: DataFrame, which: DataFrame) -> DataFrame:
    """which (a column id, and others) with the text of that document and df, the document frequencies of its shingles."""
    some = concerned(sketch.select(F.col("doc_id").alias("id"), "tag", "df"), [F.col("id")], which, ["id"]).dropDuplicates(["id", "tag"])
    texts = concerned(tagged(docs), [F.col("doc_id")], which, ["id"]).withColumnsRenamed({"doc_id": "t_id", "tag": "t_tag"})
    return which.join(some, "id").join(texts, (F.col("id") == F.col("t_id")) & (F.col("tag") == F.col("t_tag"))).drop("t_id", "t_tag", "tag")


_HEAD = "rep long, kind boolean, ids array<int>, top double, mass double, twice double, own double, base double, gone double, anchor long"


def _elements(h: np.ndarray, times: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of shingles the elements, one for each occurrence, and the shingle of each."""
    at = np.repeat(np.arange(len(h)), times)
    nth = np.arange(len(at)) - np.repeat(np.cumsum(times) - times, times)
    return mix(h[at] * U64(0x9E3779B97F4A7C15) + nth.astype(U64)), at


def _lowest(row: np.ndarray, rows: int, e: np.ndarray, w: np.ndarray, k: int) -> list[pa.Array]:
    """ids, top, mass, twice and own of sets of elements (row tells the set, ascending), as heads() has them. A set may be empty."""
    rank = -np.log(((e >> U64(11)).astype(np.float64) + 1) / (1 << 53)) / w
    o = np.lexsort((rank, row))
    full = np.bincount(row, minlength=rows)
    keep = o[np.arange(len(o)) - np.repeat(np.cumsum(full) - full, full) < k]
    size = np.minimum(full, k)
    edge = np.append(0, np.cumsum(size)).astype(np.int32)
    top = np.full(rows, np.inf)
    top[full > k] = rank[keep][edge[1:][full > k] - 1]
    step = np.clip(np.rint(np.log(w[keep] / LIGHTEST) / np.log(STEP)), 0, (1 << STEP_BITS) - 1).astype(np.uint32)
    ids = ((e[keep] >> U64(32 + STEP_BITS)).astype(np.uint32) << np.uint32(STEP_BITS) | step).view(np.int32)
    rounded = LIGHTEST * STEP ** step.astype(np.float64)
    of = np.repeat(np.arange(rows), size)
    scaled = rounded / -np.expm1(-rounded * top[of])
    mass = np.bincount(of, scaled, rows)
    scaled[np.unique(of << 32 | ids.view(np.uint32).astype(np.int64), return_index=True)[1]] = 0
    mass[full == 0] = 1
    return [pa.ListArray.from_arrays(pa.array(edge), pa.array(ids)), *map(pa.array, (top, mass, np.bincount(of, scaled, rows), np.bincount(row, w, rows)))]


def heads(weighed: DataFrame, n: int, k: int = HEAD, shingle: int = SHINGLE) -> DataFrame:
    """rep, kind, ids, top, mass, twice, own, base, gone, anchor, two rows a document: of its elements (a shingle that occurs n times is n elements of its idf's weight; where kind is true, of weight one) the k with the lowest ranks
    -ln(u) / weight, where u is the element's hash as a number from 0 to 1; top is the highest rank, or infinity if these are
    all; mass is what these estimate of own, the document's total weight. An id is 22 bits of hash over 10 bits that tell the weight in steps of
    some 0.4 percent; twice is the weight of elements whose id another one of the document has too, which sets of ids lose."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo, hi, h, times, idf, first in _sets(b, n, shingle):
                e, at = _elements(h, times)
                row = np.repeat(np.arange(hi - lo), np.diff(np.append(first, len(h))))[at]
                for kind, w in ((False, idf.astype(np.float64)[at]), (True, np.ones(len(at)))):
                    none = pa.array(np.zeros(hi - lo))
                    yield pa.RecordBatch.from_arrays(
                        [b.column("id").slice(lo, hi - lo), pa.array([kind] * (hi - lo)), *_lowest(row, hi - lo, e, w, k), none, none, pa.nulls(hi - lo, pa.int64())],
                        names=["rep", "kind", "ids", "top", "mass", "twice", "own", "base", "gone", "anchor"],
                    )

    return weighed.select("id", "text", "df").mapInArrow(run, _HEAD)


def differences(docs: DataFrame, sketch: DataFrame, n: int, pairs: DataFrame, k: int = DIFFERENT, shingle: int = SHINGLE) -> DataFrame:
    """As heads(), for pairs of a (the anchor) and b (rep), not of the elements of b but of those that only one of a and b has.

    Near copies differ from their anchor in few elements, so these are often all. With base, the anchor's weight, and gone, the
    weight of what only the anchor has, documents x and y of an anchor share base - gone(x) - gone(y) + what their differences share.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centre, of = None, None
        for b in batches:
            keys = list(zip(*(b.column(c).to_pylist() for c in ("a", "part", "id", "member")), strict=True))
            for lo, hi, h, times, idf, begin in _sets(b, n, shingle):
                rows: list[tuple[int, int, float, int]] = []
                e, w = [np.zeros(0, U64)], [np.zeros(0)]
                for (a, part, i, member), x, y in zip(keys[lo:hi], begin.tolist(), [*begin[1:].tolist(), len(h)], strict=True):
                    own, at = _elements(h[x:y], times[x:y])
                    o = np.argsort(own)
                    own, weight = own[o], idf[x:y].astype(np.float64)[at][o]
                    if not member:
                        centre, of = (own, weight), (a, part)
                        continue
                    assert of == (a, part)
                    lost, new = (~np.isin(p, q, assume_unique=True) for p, q in ((centre[0], own), (own, centre[0])))
                    e.append(np.concatenate((centre[0][lost], own[new])))
                    w.append(np.concatenate((centre[1][lost], weight[new])))
                    rows.append((i, a, centre[1][lost].sum(), int(lost.sum()), centre[1].sum(), len(centre[0])))
                if not rows:
                    continue
                row = np.repeat(np.arange(len(rows)), [len(v) for v in e[1:]])
                for kind, weight in ((False, np.concatenate(w)), (True, np.ones(len(row)))):
                    own = [pa.array([float(r[c + kind]) for r in rows], pa.float64()) for c in (4, 2)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([r[0] for r in rows], pa.int64()), pa.array([kind] * len(rows)), *_lowest(row, len(rows), np.concatenate(e), weight, k), *own, pa.array([r[1] for r in rows], pa.int64())],
                        names=["rep", "kind", "ids", "top", "mass", "twice", "own", "base", "gone", "anchor"],
                    )
        tidy()

    return _dealt(docs, sketch, pairs).mapInArrow(run, _HEAD)


def weighted_jaccard(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Sum of lesser over sum of greater weights; each side is (sorted hashes, weights)."""
    if not len(a[0]) or not len(b[0]):
        return float(len(a[0]) == len(b[0]))
    at = np.minimum(np.searchsorted(a[0], b[0]), len(a[0]) - 1)
    same = a[0][at] == b[0]
    low = np.minimum(a[1][at[same]], b[1][same]).sum()
    high = a[1].sum() + b[1].sum() - low
    return float(low / high) if high > 0 else 1.0


def vector(text: str, idf: np.ndarray, shingle: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    for t in text_runs(pa.array([text], pa.string())):
        _, h, times = shingles(t, shingle)
        return h, weights(h, times, idf).astype(np.float64)
    return np.zeros(0, U64), np.zeros(0)


def _dealt(docs: DataFrame, sketch: DataFrame, pairs: DataFrame) -> DataFrame:
    """a, part, id, member, text, df: the pairs (a, b) with b's text (member), behind that of a.

    A star of pairs about one a is dealt out in groups of about 256 members, each with the centre's text in front; a task
    reads its groups as a stream and holds one centre at a time.
    """
    stars = pairs.groupBy("a").agg((F.floor(F.count("*") / _STAR) + 1).alias("parts"))
    members = pairs.join(stars, "a").select("a", F.pmod(F.xxhash64("b"), F.col("parts")).alias("part"), F.col("b").alias("id"), F.lit(True).alias("member"))
    # centres come from the counts, so the pairs are dealt once; a group may be left without a member
    centres = stars.select("a", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), F.col("a").alias("id"), F.lit(False).alias("member"))
    sides = cut(members.unionAll(centres), "near-sides")
    placed = weighed_texts(docs, sketch, sides).repartition("a", "part").sortWithinPartitions("a", "part", "member", "id")
    return placed.select("a", "part", "id", "member", "text", "df")


def verified(docs: DataFrame, sketch: DataFrame, n: int, pairs: DataFrame, threshold: float, shingle: int = SHINGLE) -> DataFrame:
    """(a, b, similarity) of the pairs (a, b) that reach the threshold by tf * idf or by tf (the greater counts), from the texts of docs and sketches() of its n rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centre, at = None, None
        for b in batches:
            out: list[tuple[int, int, float]] = []
            keys = list(zip(*(b.column(c).to_pylist() for c in ("a", "part", "id", "member")), strict=True))
            for lo, hi, h, times, idf, begin in _sets(b, n, shingle):
                w, tf, ends = (times * idf).astype(np.float64), times.astype(np.float64), np.append(begin, len(h))
                for (a, part, i, member), x, y in zip(keys[lo:hi], ends[:-1].tolist(), ends[1:].tolist(), strict=True):
                    if not member:
                        if at != (a, part):
                            centre, at = (h[x:y], w[x:y], tf[x:y]), (a, part)
                        continue
                    s = max(weighted_jaccard((centre[0], centre[k]), (h[x:y], v[x:y])) for k, v in ((1, w), (2, tf)))
                    if s >= threshold:
                        out.append((a, i, s))
            cols = list(zip(*out, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.float64())], names=["a", "b", "similarity"])
        tidy()

    return _dealt(docs, sketch, pairs).mapInArrow(run, "a long, b long, similarity double")


def _agree(x: str, y: str, least: int = AGREE) -> F.Column:
    """Whether so many samples may agree. Those that do agree in all of their four bits; of others one in sixteen seems to."""
    apart = F.lit(0)
    for c in SAMPLED:
        v = F.col(f"{x}{c}").bitwiseXOR(F.col(f"{y}{c}"))
        v = v.bitwiseOR(F.shiftright(v, 1))
        v = v.bitwiseOR(F.shiftright(v, 2))
        apart = apart + F.bit_count(v.bitwiseAND(F.lit(_EACH_FOURTH)))
    return apart <= SAMPLES - least


def _near(x: str, y: str) -> F.Column:
    """Whether a pair, met in the first band of its kind that it shares, may reach the threshold: by total weights, by samples, and last by the
    weight of what both share among their lowest ranked elements.

    An element of weight w is among the lowest ranked of both with probability 1 - exp(-w * top), the lesser top. Its share in
    the elements of the side with that top estimates the share in what these are drawn from: the document, or in large buckets its
    difference from the anchor, whose lesser weight makes the error less. What few pairs need lies in a struct, which the join opens for these
    alone.
    """
    total, c = (lambda side: F.col(f"{side}total")), (lambda side, name: F.col(f"{side}more")[name])
    light = F.least(total(x), total(y)) >= F.greatest(total(x), total(y)) * (THRESHOLD - 1e-6)
    earlier = F.lit(False)
    for k in range(BANDS - 1):
        earlier = earlier | ((F.col("band") % BANDS > k) & (F.col(f"{x}band{k}") == F.col(f"{y}band{k}")))
    top = F.least(c(x, "top"), c(y, "top"))
    weight = lambda v: F.exp(v.bitwiseAND(F.lit((1 << STEP_BITS) - 1)) * float(np.log(STEP))) * LIGHTEST
    common = F.array_intersect(c(x, "ids"), c(y, "ids"))
    plain = F.aggregate(common, F.lit(0.0), lambda sum_, v: sum_ + weight(v))
    scaled = F.aggregate(common, F.lit(0.0), lambda sum_, v: sum_ + weight(v) / (1.0 - F.exp(-weight(v) * top)))
    lead = lambda a, b: F.when(c(x, "top") <= c(y, "top"), a).otherwise(b)
    found = F.when(top == float("inf"), plain).otherwise(scaled) + F.greatest(c(x, "twice"), c(y, "twice"))
    own = lead(c(x, "own"), c(y, "own"))
    both = c(x, "base") - c(x, "gone") - c(y, "gone") + found / lead(c(x, "mass"), c(y, "mass")) * own
    share = lambda v: v / (1 + v)
    # a share of a half is less sure than one of 0.89, which documents at 0.8 have: by 1.6 times
    slack = F.least(F.lit(1.0), own / lead(total(x), total(y)) * F.when(c(x, "base") > 0, 1.6).otherwise(1.0)) * (share(WHOLE_LEAST) - share(HEAD_LEAST))
    # where all elements are there, only rounding is left: it takes a step at most from what is found, which is no more than own
    least = F.when(top < float("inf"), (total(x) + total(y)) * (share(WHOLE_LEAST) - slack)).otherwise((total(x) + total(y)) * share(THRESHOLD - 1e-6) - own * (STEP - 1))
    # the cheapest first: most pairs end before arrays are looked at
    return light & _agree(x, y, AGREE_ACROSS) & ~earlier & (both >= least)


def groups(docs: DataFrame, threshold: float = THRESHOLD, shingle: int = SHINGLE) -> DataFrame:
    """One row per document: doc_id, class_id (lowest id with equal weighted shingles), component_id (lowest id that verified links reach), kept.

    Text that is null or has no words is near nothing; rows that repeat an id are one document; rows without an id are left
    out. An empty table gives no rows; other columns are ignored.
    """
    spark: SparkSession = docs.sparkSession
    n = docs.count()
    bounded_batches(spark)
    sketch = sketches(docs, n, shingle)
    classes = cut(
        sketch.groupBy("sig1", "sig2").agg(F.min("doc_id").alias("rep"), *[F.first(c).alias(c) for c in ("bands", *SAMPLED, "total", *PLAIN, "plain")]),
        "near-classes",
    )
    of = sketch.select("doc_id", "sig1", "sig2").join(classes.select("sig1", "sig2", "rep"), ["sig1", "sig2"]).groupBy("doc_id").agg(F.min("rep").alias("class_id"))

    kind = F.col("band") >= BANDS
    small = _kinds(classes)
    placed = classes.select("rep", F.posexplode("bands").alias("band", "value"))
    # hashes pick the same classes in every bucket that has them, so buckets share their centres
    picked = [F.min_by("rep", F.xxhash64("rep", F.lit(k))).alias(f"pick{k}") for k in range(_MORE)]
    buckets = placed.groupBy("band", "value").agg(F.min("rep").alias("lowest"), F.count("*").alias("size"), *picked).where("size > 1")
    centres = F.when(F.col("size") > _CROWD, F.array_distinct(F.array("lowest", *[f"pick{k}" for k in range(_MORE)]))).otherwise(F.array("lowest"))
    anchor = F.when(F.col("size") > _CROWD, F.col("pick0"))
    members = cut(placed.join(buckets.select("band", "value", centres.alias("centres"), anchor.alias("anchor")), ["band", "value"]), "near-buckets")
    stars = members.select(F.explode("centres").alias("a"), F.col("rep").alias("b"), kind.alias("kind")).where("a <> b").distinct()
    tried = cut(_screened(stars, small).distinct(), "near-stars")
    links = cut(verified(docs, sketch, n, tried, threshold, shingle).select("a", "b"), "near-links", clean=True)
    label = cut(components(links), "near-labels")
    mixed = _mixed(members, label).select("band", kind.alias("kind"), "value", "rep", "component", "anchor", F.ceil(F.col("size") / _DEAL).cast("int").alias("deals"))
    left = cut(mixed, "near-left")
    alone = weighed_texts(docs, sketch, left.where("anchor is null").select(F.col("rep").alias("id")).distinct())
    anchored = left.where("anchor is not null").select(F.col("anchor").alias("a"), F.col("rep").alias("b")).distinct()
    fine = cut(heads(alone, n, shingle=shingle).unionAll(differences(docs, sketch, n, anchored, shingle=shingle)), "near-heads")
    apart = [F.col("of_kind")[k].alias(f"band{k}") for k in range(BANDS - 1)]
    more = cut(fine.join(small, ["rep", "kind"]).select("rep", "kind", F.coalesce("anchor", "rep").alias("from"), F.col("anchor").isNull().alias("whole"), "total", *SAMPLED, *apart, F.struct("ids", "top", "mass", "twice", "own", "base", "gone").alias("more")), "near-more")
    left = left.select("band", "kind", "value", "rep", "component", "deals", F.coalesce("anchor", "rep").alias("from"), F.col("anchor").isNull().alias("whole"))
    # a large bucket is dealt to several tasks, each of which has one part of it against the whole
    columns = ("rep", "component", *more.columns[4:])
    side = lambda c, deal: left.join(more, ["rep", "kind", "from", "whole"]).select("band", "value", deal.alias("deal"), *[F.col(v).alias(f"{c}{v}") for v in columns])
    x, y = side("x", F.pmod(F.xxhash64("rep"), F.col("deals")).cast("int")), side("y", F.explode(F.sequence(F.lit(0), F.col("deals") - 1)))
    across = x.join(y, ["band", "value", "deal"]).where((F.col("xcomponent") < F.col("ycomponent")) & _near("x", "y"))
    second = across.select(F.least("xrep", "yrep").alias("a"), F.greatest("xrep", "yrep").alias("b")).distinct()
    known = tried.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    second = cut(second.join(known, ["a", "b"], "left_anti"), "near-across", clean=True)
    if not second.isEmpty():
        links = links.unionAll(cut(verified(docs, sketch, n, second, threshold, shingle).select("a", "b"), "near-links", clean=True))
        label = cut(components(links), "near-labels")

    everyone = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id is not null").distinct()
    out = everyone.join(of, "doc_id", "left").withColumn("class_id", F.coalesce("class_id", "doc_id"))
    out = out.join(label.select(F.col("id").alias("class_id"), "component"), "class_id", "left").withColumn("component_id", F.coalesce("component", "class_id"))
    return out.select("doc_id", "class_id", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))


def _mixed(members: DataFrame, label: DataFrame) -> DataFrame:
    """band, value, rep, component, lo, size of the buckets that hold several components."""
    named = members.join(label.select(F.col("id").alias("rep"), "component"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    mixed = named.groupBy("band", "value").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("size")).where("lo < hi").drop("hi")
    return named.join(mixed, ["band", "value"])


def _kinds(classes: DataFrame) -> DataFrame:
    """rep, kind (whether by tf), four bits of each sample, total and of_kind (keys of the bands), two rows a class."""
    of = lambda kind, sampled, total: F.struct(
        F.lit(kind).alias("kind"), *[F.col(c).alias(s) for c, s in zip(sampled, SAMPLED, strict=True)], F.col(total).alias("total"), F.slice("bands", 1 + kind * BANDS, BANDS).alias("of_kind")
    )
    return classes.select("rep", F.explode(F.array(of(False, SAMPLED, "total"), of(True, PLAIN, "plain"))).alias("k")).select("rep", "k.*")


def _screened(pairs: DataFrame, small: DataFrame) -> DataFrame:
    side = lambda key, c: small.select(F.col("rep").alias(key), "kind", *[F.col(v).alias(f"{c}{v}") for v in SAMPLED])
    return pairs.join(side("a", "x"), ["a", "kind"]).join(side("b", "y"), ["b", "kind"]).where(_agree("x", "y")).select("a", "b")


def keep_one(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs with one document of each near-duplicate group, the one of the lowest id; all columns stay. Of rows that repeat an id all stay or go."""
    gone = groups(docs, threshold).where(~F.col("kept")).select(F.col("doc_id").alias("gone_id"))
    return without(docs, [F.col("doc_id").cast("long")], cut(gone, "near-gone"))
