"""Token ids in a binary file format: ids ranked by frequency, in byte-aligned variable-length code with separate control bytes.

Steps: encode every text once and keep the ids; count every id over the whole corpus; give the most frequent id rank 0;
deal the documents out by ranges of doc_id and write each range's ranks in blocks; read the blocks back.

A block is one binary value: a header of three little-endian 32-bit integers (documents, ids, data bytes), the length of each
document in ids (32-bit), one control byte for every four ids (two bits each: bytes of the id less one, lowest bits first)
and the data bytes, little-endian. A decoder knows where each id lies from the control bytes alone, by a table of 256 rows.
Blocks travel in Parquet files, so every store that Spark writes to holds them and a lost task leaves no half file.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from collections.abc import Iterator
from operator import itemgetter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import cut, text_runs, tidy

#: End-of-document id.
END = 1
#: Entries that a worker's memory of encoded stretches holds before it starts afresh.
MEMO = 600_000
#: Text bytes that are encoded at once.
RUN_BYTES = 4 << 20
#: Ids in a block, about.
BLOCK_IDS = 1 << 20
#: Ids in a part at most on average, and at least where that makes fewer parts than the session's shuffles have.
PART_IDS, LEAST_PART_IDS = 1 << 24, 1 << 20

_LENGTHS = np.array([[(c >> (2 * k) & 3) + 1 for k in range(4)] for c in range(256)], dtype=np.uint8)


def pack(ranks: np.ndarray, lengths: np.ndarray) -> bytes:
    """One block from the ranks of its documents, one after another, and the documents' lengths."""
    n = len(ranks)
    r = np.zeros(-(-n // 4) * 4, np.uint32)
    r[:n] = ranks
    widest = max(2, (int(r.max(initial=0)).bit_length() + 7) // 8)
    size = (r > 0xFF).astype(np.uint8)
    for k in range(2, widest):
        size += r > (1 << 8 * k) - 1
    quad = size.reshape(-1, 4)
    control = quad[:, 0] | quad[:, 1] << 2 | quad[:, 2] << 4 | quad[:, 3] << 6
    cells = r[:n].astype("<u2" if widest == 2 else "<u4").view(np.uint8).reshape(n, 2 if widest == 2 else 4)
    used = np.empty(cells.shape, bool)
    used[:, 0] = True
    for k in range(1, cells.shape[1]):
        np.greater_equal(size[:n], k, out=used[:, k])
    data = cells[used]
    head = np.array([len(lengths), n, len(data)], "<u4")
    return b"".join(x.tobytes() for x in (head, np.asarray(lengths, "<u4"), control.astype(np.uint8), data))


def unpack(block: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(ranks, lengths of the documents) of a block, decoded by table lookup."""
    docs, n, size = (int(x) for x in np.frombuffer(block, "<u4", 3))
    lengths = np.frombuffer(block, "<u4", docs, 12)
    at = 12 + 4 * docs
    control = np.frombuffer(block, np.uint8, -(-n // 4), at)
    data = np.zeros(size + 4, np.uint8)
    data[:size] = np.frombuffer(block, np.uint8, size, at + len(control))
    width = _LENGTHS[control].reshape(-1)[:n]
    begin = np.zeros(n, np.int64)
    np.cumsum(width[:-1], out=begin[1:])
    out = data[begin].astype(np.uint32)
    for k in range(1, 4):
        wide = np.flatnonzero(width > k)
        if not len(wide):
            break
        out[wide] |= data[begin[wide] + k].astype(np.uint32) << np.uint32(8 * k)
    return out, lengths


#: A stretch of these characters only is cut into pieces here exactly as the tokenizer cuts it: Latin letters in runs, digits
#: one by one, other signs in runs, contractions first. All are in normal form, and each has one small letter.
_LATIN = re.compile("[\x21-\x7e\u00c0-\u012f\u0131-\u017f]+")
_PIECE = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-z\u00df-\u00f6\u00f8-\u017f]+|[0-9]|[^a-z0-9\u00df-\u00f6\u00f8-\u017f]+")


class Memo:
    """A dictionary of bounded size: what was not used for `size` additions is forgotten."""

    def __init__(self, size: int):
        self.size, self.young, self.old = size, {}, {}

    def missing(self, keys: set, renew: bool = False) -> list:
        """Keys that are not known; the known ones are in `young` afterwards. renew: a full memory may start afresh now."""
        if renew and len(self.young) > self.size:
            self.old, self.young = self.young, {}
        out = []
        for k in keys.difference(self.young):
            v = self.old.get(k)
            if v is None:
                out.append(k)
            else:
                self.young[k] = v
        return out


#: A full stop or comma between a letter and white space is a piece of its own.
_STOP = re.compile(rb"(?<=[a-z])([.,])(?=[ \n])")


class Encoder:
    """A tokenizer behind a memory of stretches between ASCII white space.

    The tokenizer drops white space and never joins across it, so a text's ids are those of its stretches in turn. It also
    ignores the case of ASCII letters and parts letters from other signs, so texts are lowered and common stops are moved off
    their words first, which leaves fewer stretches to know. New Latin stretches are cut into pieces that are encoded many at
    a time, parted by blanks: a piece's last id is the next one that ends a word. Any other goes to the tokenizer as it is.
    """

    def __init__(self, path: str, memo: int = MEMO):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks fill the cores already
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        form = json.loads(self.model.to_str())
        steps = [x["type"] for x in (form["normalizer"] or {}).get("normalizers", [])]
        split = str((form["pre_tokenizer"] or {}).get("pretokenizers", [{}])[0].get("pattern"))
        #: Whether this is the tokenizer whose cuts _PIECE repeats; for any other, stretches are not cut.
        self.cuts = steps == ["NFC", "Replace", "Lowercase"] and r"[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+" in split.replace("\\\\", "\\")
        ends = form["model"].get("end_of_word_suffix") or ""
        # pieces are normal and cut already: the same merges without normalizer and patterns
        lean = form | {"normalizer": None, "added_tokens": [], "pre_tokenizer": {"type": "Sequence", "pretokenizers": [{"type": "WhitespaceSplit"}, form["pre_tokenizer"]["pretokenizers"][1]]}} if self.cuts else form
        self.merges = Tokenizer.from_str(json.dumps(lean))
        self.ends_word = np.zeros(self.model.get_vocab_size(), bool)
        if ends:
            for token, i in self.model.get_vocab(with_added_tokens=True).items():
                self.ends_word[i] = token.endswith(ends)
        self.known = Memo(memo)

    def _encode_pieces(self, pieces: list[bytes]) -> None:
        known = self.known.young
        for lo in range(0, len(pieces), 4096):
            some = pieces[lo : lo + 4096]
            ids = np.array(self.merges.encode(b" ".join(some).decode(), add_special_tokens=False).ids, "<u4")
            stops = np.flatnonzero(self.ends_word[ids]) + 1
            if len(stops) != len(some):
                raise RuntimeError("the tokenizer does not end each piece with a word end")
            raw, at = ids.tobytes(), 0
            for p, stop in zip(some, (4 * stops).tolist(), strict=True):
                known[p] = raw[at:stop]
                at = stop

    def _learn(self, new: list[bytes]) -> None:
        single: list[bytes] = []
        several: list[tuple[bytes, list[bytes]]] = []
        whole: list[bytes] = []
        for w in new:
            s = w.decode()
            if self.cuts and _LATIN.fullmatch(s) and "<|" not in s:
                pieces = _PIECE.findall(s.lower())
                if len(pieces) == 1 and pieces[0] == s:
                    single.append(w)
                else:
                    several.append((w, [p.encode() for p in pieces]))
            else:
                whole.append(w)
        self._encode_pieces(single)
        self._encode_pieces(self.known.missing({p for _, ps in several for p in ps}))
        known = self.known.young
        for w, ps in several:
            known[w] = b"".join([known[p] for p in ps])
        if whole:
            got = self.model.encode_batch_fast([w.decode() for w in whole], add_special_tokens=False)
            known.update(zip(whole, (np.array(e.ids, "<u4").tobytes() for e in got), strict=True))

    def encode(self, texts: list[bytes]) -> list[bytes]:
        """Ids of each text as little-endian 32-bit integers."""
        if self.cuts:
            texts = [t if b"<|" in t else _STOP.sub(rb" \1", t.lower()) for t in texts]
        split = [t.split() for t in texts]
        new = self.known.missing(set().union(*split), renew=True)
        if new:
            self._learn(new)
        known = self.known.young
        return [b"".join(itemgetter(*s)(known)) if len(s) > 1 else b"".join([known[w] for w in s]) for s in split]


_encoders: dict[tuple[str, int], Encoder] = {}


def encoder(path: str, memo: int = MEMO) -> Encoder:
    if (path, memo) not in _encoders:
        _encoders.clear()
        _encoders[path, memo] = Encoder(path, memo)
    return _encoders[path, memo]


#: What a row of encoded output is: a document, or a task's counts of ids.
DOCUMENT, COUNTS = 0, 1


def encoded(docs: DataFrame, tokenizer_path: str, end: int = END, memo: int = MEMO, keep: bool = True) -> DataFrame:
    """Rows of two kinds. DOCUMENT: doc_id, n_tokens and ids (binary, little-endian, 16 bits where all fit, else 32; wide tells which).
    COUNTS: once a task, ids holds how often each id occurred in the task's documents (64 bits each). Null text: the end id alone.

    memo: stretches that a worker remembers. keep: whether it does so beyond a task, for the next one.
    """
    tail = np.array([end], "<u4").tobytes()
    names = ["kind", "doc_id", "n_tokens", "wide", "ids"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer_path, memo)
        total = np.zeros(0, np.int64)
        for b in batches:
            ids = b.column("doc_id")
            for t in text_runs(b.column("text"), limit=RUN_BYTES):
                raw = [x + tail for x in enc.encode([t.raw(i) for i in range(t.hi - t.lo)])]
                flat = np.frombuffer(b"".join(raw), "<u4")
                c = np.bincount(flat)
                if len(c) > len(total):
                    total, c = c, total
                total[: len(c)] += c
                n = len(raw)
                size = np.fromiter(map(len, raw), np.int64, n)
                wide = len(c) > 0x10000 or len(total) > 0x10000 and bool((flat > 0xFFFF).any())
                if not wide:
                    flat, size = flat.astype("<u2"), size // 2
                offsets = np.zeros(n + 1, np.int32)
                np.cumsum(size, out=offsets[1:])
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.full(n, DOCUMENT, np.int32)),
                        ids.slice(t.lo, n),
                        pa.array(size // (4 if wide else 2)),
                        pa.array(np.full(n, wide)),
                        pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(offsets), pa.py_buffer(flat)]),
                    ],
                    names=names,
                )
        yield pa.RecordBatch.from_arrays([pa.array([COUNTS], pa.int32()), pa.array([None], pa.int64()), pa.array([0], pa.int64()), pa.array([True]), pa.array([total.astype("<i8").tobytes()], pa.binary())], names=names)
        if not keep:
            del enc
            _encoders.clear()
            tidy()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "kind int, doc_id long, n_tokens long, wide boolean, ids binary")


def _ids(ids: bytes, wide: bool) -> np.ndarray:
    return np.frombuffer(ids, "<u4" if wide else "<u2")


def id_counts(tokens: DataFrame) -> DataFrame:
    """(id, n) over all documents, from the counts that the encoding tasks have left."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for b in batches:
            for ids in b.column("ids").to_pylist():
                c = np.frombuffer(ids, "<i8")
                if len(c) > len(total):
                    total, c = c.copy(), total
                total[: len(c)] += c
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(total[at], pa.int64())], names=["id", "n"])

    return tokens.where(F.col("kind") == COUNTS).select("ids").mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))


def write(docs: DataFrame, tokenizer_path: str, path: str, end: int = END, parts: int | None = None, memo: int = MEMO, keep: bool = True) -> np.ndarray:
    """Encodes docs into the binary format under path: `blocks`, and `ranks`, the table that gives each rank's id. Returns the latter.

    Blocks are in ascending doc_id order: part by part, and within a part by block number. Rows that repeat a doc_id (or have
    none; these come first) stand one after another, over as many parts as it takes. An empty table gives no block.
    """
    spark = docs.sparkSession
    tokens = cut(encoded(docs, tokenizer_path, end, memo, keep), "token-ids")
    counts = id_counts(tokens).collect()  # one row for each id in use, at most the vocabulary
    of_rank = np.array([r["id"] for r in sorted(counts, key=lambda r: (-r["n"], r["id"]))], np.uint32)
    rank_of = np.zeros(int(of_rank.max()) + 1 if len(of_rank) else 1, np.uint32)
    rank_of[of_rank] = np.arange(len(of_rank), dtype=np.uint32)
    shared = spark.sparkContext.broadcast(rank_of)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int] = []
        ranks: list[np.ndarray] = []
        held, number, before = 0, 0, 0

        def block() -> pa.RecordBatch:
            lengths = np.array([len(r) for r in ranks], np.uint32)
            return pa.RecordBatch.from_arrays(
                [
                    pa.array([number], pa.int32()),
                    pa.array([before], pa.int64()),
                    pa.array([ids], pa.list_(pa.int64())),
                    pa.array([held], pa.int64()),
                    pa.array([pack(np.concatenate(ranks), lengths)], pa.binary()),
                ],
                names=["block", "start", "doc_ids", "n_tokens", "data"],
            )

        for b in batches:
            for i, x, wide in zip(b.column("doc_id").to_pylist(), b.column("ids").to_pylist(), b.column("wide").to_pylist(), strict=True):
                ids.append(i)
                ranks.append(shared.value[_ids(x, wide)])
                held += len(ranks[-1])
                if held >= BLOCK_IDS:
                    yield block()
                    ids, ranks, held, number, before = [], [], 0, number + 1, before + held
        if ids:
            yield block()

    total = sum(r["n"] for r in counts)
    n = parts or max(1, -(-total // PART_IDS), min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // LEAST_PART_IDS)))
    # tokens are written already, so a row's place in them is fixed; it parts the rows of one doc_id
    placed = tokens.where(F.col("kind") == DOCUMENT).select("doc_id", "wide", "ids", F.monotonically_increasing_id().alias("place"))
    ordered = placed.repartitionByRange(n, "doc_id", "place").sortWithinPartitions("doc_id", "place")
    blocks = ordered.mapInArrow(run, "block int, start long, doc_ids array<long>, n_tokens long, data binary")
    # parts are ranges, so their numbers are in the order of ids
    blocks.withColumn("part", F.spark_partition_id()).write.parquet(f"{path}/blocks")
    table = pa.table({"rank": pa.array(np.arange(len(of_rank))), "id": pa.array(of_rank.astype(np.int64))})
    spark.createDataFrame(table).coalesce(1).write.parquet(f"{path}/ranks")
    return of_rank


def ranks(spark: SparkSession, path: str) -> np.ndarray:
    """The id of each rank, from written files: one row for each id in use, at most the vocabulary."""
    rows = spark.read.schema("rank long, id long").parquet(f"{path}/ranks").collect()
    out = np.zeros(len(rows), np.uint32)
    for r in rows:
        out[r["rank"]] = r["id"]
    return out


def read(spark: SparkSession, path: str, of_rank: np.ndarray | None = None, with_ids: bool = False) -> DataFrame:
    """Documents of written blocks: doc_id, start (ids of all documents before), n_tokens, ids_crc32, and if asked ids (binary,
    32-bit little-endian). of_rank: the table of ranks if it is at hand; else it is read."""
    of_rank = ranks(spark, path) if of_rank is None else of_rank
    blocks = spark.read.parquet(f"{path}/blocks")
    shared = spark.sparkContext.broadcast(of_rank)
    # one row for each part that was written: at most as many as the write had partitions
    sizes = blocks.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    upto = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    begins = sizes.select("part", F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("part_start"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                ranks, lengths = unpack(b.column("data")[k].as_py())
                ids = shared.value[ranks].astype("<u4")
                edge = np.zeros(len(lengths) + 1, np.int64)
                np.cumsum(lengths, out=edge[1:])
                parts = [ids[edge[i] : edge[i + 1]].tobytes() for i in range(len(lengths))]
                out = {
                    "doc_id": pa.array(b.column("doc_ids")[k].as_py(), pa.int64()),
                    "start": pa.array(edge[:-1] + b.column("start")[k].as_py(), pa.int64()),
                    "n_tokens": pa.array(lengths.astype(np.int64), pa.int64()),
                    "ids_crc32": pa.array([zlib.crc32(x) for x in parts], pa.int64()),
                } | ({"ids": pa.array(parts, pa.binary())} if with_ids else {})
                yield pa.RecordBatch.from_pydict(out)

    placed = blocks.join(F.broadcast(begins), "part").select("doc_ids", "data", (F.col("start") + F.col("part_start")).alias("start"))
    return placed.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids)
