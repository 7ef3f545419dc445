"""Finding every window of a fixed length that occurs more than once, in two rounds.

Shared by the byte-level index (`substring_index`) and the word-level trees (`substring_trees`).

A window's anchor is the lowest hash among its short grams, the leftmost on a tie. Equal windows have equal anchors, and
neighbouring windows mostly share one, so a text falls into segments: runs of windows with one anchor. Round one moves only
hashes: an anchor that occurs once cannot lie in a repeat and ends here; of segments that are equal as a whole, by a hash of
their text and by that of their anchor, one is looked at further. Round two fetches the text of the distinct segments of each
anchor that has several, deals them out by anchor into groups of a bounded size and hands each group to an exact index. An
anchor whose segments exceed a group is parted by longer grams, as often as it takes (at last by the whole window, which has
no two distinct segments): whatever is compared, is compared in the index.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import U64, Rolling, Texts, concerned, cut, text_runs

#: Text bytes in a group that one task indexes at a time.
GROUP_BYTES = 1 << 19
#: Text bytes that are cut into segments at a time; some twenty arrays of eight bytes a symbol live meanwhile.
RUN_BYTES = 1 << 19
#: Bits of a place in a run, where a run has fewer symbols; a longer one takes as many as it needs from its hashes.
_PLACE_BITS = 28
_NO_ID = -(1 << 63)


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each stretch of this width, by doubling."""
    have = 1
    while have * 2 <= width:
        x = np.minimum(x[:-have], x[have:])
        have *= 2
    if have < width:
        x = np.minimum(x[: len(x) - (width - have)], x[width - have :])
    return x


@dataclass
class Segments:
    row: np.ndarray
    start: np.ndarray
    n: np.ndarray
    anchor: np.ndarray
    #: First symbol in the run, and the one behind the last.
    begin: np.ndarray
    end: np.ndarray


def segments(symbols: np.ndarray, first: np.ndarray, window: int, gram: int, sides: bool) -> Segments:
    """Segments of texts that stand one after another: text r has the symbols first[r] to first[r + 1].

    sides: a segment's windows are parted into those with half a window or more before the gram and the others, which have
    as much behind it; the gram and that half are the anchor. A longer anchor repeats less often by chance.
    """
    count = len(symbols) - window + 1
    if count <= 0:
        z = np.zeros(0, np.int64)
        return Segments(z, z, z, z, z, z)
    rolled = Rolling(symbols)
    grams = rolled.every(gram)
    bits = max(_PLACE_BITS, len(grams).bit_length())
    mask = U64((1 << bits) - 1)
    lowest = sliding_min((grams & ~mask) | np.arange(len(grams), dtype=U64), window - gram + 1)
    at = (lowest & mask).astype(np.int64)
    end = np.repeat(first[1:], np.diff(first))[:count]
    valid = np.arange(window, window + count) <= end
    change = np.empty(count, bool)
    change[0] = True
    np.not_equal(at[1:], at[:-1], out=change[1:])
    begins = valid & change
    begins[1:] |= valid[1:] & ~valid[:-1]
    stops = valid.copy()
    stops[:-1] &= change[1:] | ~valid[1:]
    s, e = np.flatnonzero(begins), np.flatnonzero(stops) + 1
    if not sides:
        anchor = grams[at[s]]
    else:
        a, half = at[s], (window - gram) // 2
        left = np.clip(a - s - half + 1, 0, e - s)
        i, j = np.flatnonzero(left), np.flatnonzero(left < e - s)
        anchor = np.concatenate((rolled.at(a[i] - half, a[i] + gram), rolled.at(a[j], a[j] + window - half)))
        s, e = np.concatenate((s[i], (s + left)[j])), np.concatenate(((s + left)[i], e[j]))
    row = np.searchsorted(first, s, side="right") - 1
    return Segments(row, s - first[row], e - s, anchor.view(np.int64), s, e - 1 + window)


@dataclass
class Unit:
    """What a window is made of. grams: lengths of the prefixes that anchors are told by, each longer, the last a window;
    symbols: codes of a run's symbols and where each text begins; plain: a run's bytes with nothing but symbols and what parts
    them, and where each symbol begins and ends; pieces: the bytes of stretches of one text's symbols; symbol_bytes: a symbol's
    usual size; sides: see `segments`."""

    name: str
    window: int
    grams: tuple[int, ...]
    symbols: Callable
    plain: Callable
    pieces: Callable
    symbol_bytes: int
    sides: bool


def contents(t: Texts, s: Segments, unit: Unit) -> np.ndarray:
    """Hashes of the segments' texts."""
    buf, begin, end = unit.plain(t)
    raw, digest = memoryview(buf), xxhash.xxh3_64_intdigest
    if begin is None:
        return np.fromiter((digest(raw[i:j]) for i, j in zip(s.begin.tolist(), s.end.tolist(), strict=True)), U64, len(s.begin)).view(np.int64)
    return np.fromiter((digest(raw[i:j]) for i, j in zip(begin[s.begin].tolist(), end[s.end - 1].tolist(), strict=True)), U64, len(s.begin)).view(np.int64)


def keyed(docs: DataFrame) -> DataFrame:
    """Documents under a key of id and text hash: rows with one id and different texts are different documents."""
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)).alias("k"), F.hash("text").alias("tag"), "text"
    )


_SEG = "anchor long, content long, k long, tag int, start int, n int, judged boolean"


def anchors(docs: DataFrame, unit: Unit) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t in text_runs(b.column("text"), limit=RUN_BYTES):
                yield pa.RecordBatch.from_arrays([pa.array(segments(*unit.symbols(t), unit.window, unit.grams[0], unit.sides).anchor)], names=["anchor"])

    return docs.where(F.col("text").isNotNull()).select("text").mapInArrow(run, "anchor long")


def segment_rows(docs: DataFrame, unit: Unit) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, tags = b.column("k").to_numpy(), b.column("tag").to_numpy()
            for t in text_runs(b.column("text"), limit=RUN_BYTES):
                s = segments(*unit.symbols(t), unit.window, unit.grams[0], unit.sides)
                row = s.row + t.lo
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(s.anchor), pa.array(contents(t, s, unit)), pa.array(ids[row]), pa.array(tags[row]),
                        pa.array(s.start.astype(np.int32)), pa.array(s.n.astype(np.int32)), pa.array(np.ones(len(row), bool)),
                    ],
                    names=["anchor", "content", "k", "tag", "start", "n", "judged"],
                )

    return docs.where(F.col("text").isNotNull()).select("k", "tag", "text").mapInArrow(run, _SEG)


def fetched(docs: DataFrame, which: DataFrame, unit: Unit) -> DataFrame:
    """The text of segments: anchor, k, tag, start, n, judged, piece. A document that is given twice gives its pieces twice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for i in range(b.num_rows):
                w = b.column("wanted")[i].as_py()
                k, tag = b.column("k")[i].as_py(), b.column("tag")[i].as_py()
                got = unit.pieces(b.column("text")[i].as_py().encode(), [(x["start"], x["start"] + x["n"] + unit.window - 1) for x in w])
                out += [(x["anchor"], k, tag, x["start"], x["n"], x["judged"], p) for x, p in zip(w, got, strict=True)]
            if out:
                cols = list(zip(*out, strict=True))
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.bool_(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["anchor", "k", "tag", "start", "n", "judged", "piece"])

    wanted = which.groupBy("k", "tag").agg(F.collect_list(F.struct("anchor", "start", "n", "judged")).alias("wanted"))  # within one document
    # documents are told apart before their text is shuffled
    some = concerned(docs, [F.col("k"), F.col("tag")], which, ["k", "tag"]).join(wanted, ["k", "tag"]).select("k", "tag", "text", "wanted")
    return some.mapInArrow(run, "anchor long, k long, tag int, start int, n int, judged boolean, piece binary")


def parted(pieces: DataFrame, unit: Unit, gram: int) -> DataFrame:
    """Segments of the pieces by anchors of a longer gram."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            names = ("k", "tag", "start", "judged")
            k, tag, start, judged = (b.column(c).to_numpy(zero_copy_only=False) for c in names)
            for t in text_runs(b.column("piece"), limit=RUN_BYTES):
                s = segments(*unit.symbols(t), unit.window, gram, unit.sides)
                row = s.row + t.lo
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(s.anchor), pa.array(contents(t, s, unit)), pa.array(k[row]), pa.array(tag[row]),
                        pa.array((start[row] + s.start).astype(np.int32)), pa.array(s.n.astype(np.int32)), pa.array(judged[row]),
                    ],
                    names=["anchor", "content", "k", "tag", "start", "n", "judged"],
                )

    return pieces.select("k", "tag", "start", "judged", "piece").mapInArrow(run, _SEG).dropDuplicates(["anchor", "k", "tag", "start"])


def indexed(pieces: DataFrame, unit: Unit, index: Callable, keep_first: bool, groups: int) -> DataFrame:
    """Runs of windows to remove (k, tag, start, n) that the index finds, anchor by anchor, in groups of a bounded size."""

    def run(part: pa.Table) -> pa.Table:
        # rows that repeat (one document given twice) are one piece
        part = part.sort_by([("anchor", "ascending"), ("k", "ascending"), ("tag", "ascending"), ("start", "ascending")])
        seen, keep = None, []
        for i, key in enumerate(zip(*(part.column(c).to_pylist() for c in ("anchor", "k", "tag", "start")), strict=True)):
            if key != seen:
                keep.append(i)
            seen = key
        part = part.take(keep)
        starts = part.column("start").to_numpy()
        order = np.lexsort((starts, part.column("tag").to_numpy(), part.column("k").to_numpy()))
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        # a piece's earliest windows come first; two pieces of one document and anchor are in order of their starts
        found = list(index(part.column("piece").to_pylist(), rank, part.column("judged").to_numpy(zero_copy_only=False), unit, keep_first))
        which = np.array([f[0] for f in found], np.int64)
        return pa.table(
            {
                "k": part.column("k").take(which),
                "tag": part.column("tag").take(which),
                "start": pa.array((starts[which] + np.array([f[1] for f in found], np.int64)).astype(np.int32)),
                "n": pa.array([f[2] for f in found], pa.int32()),
            }
        )

    grp = F.pmod(F.xxhash64("anchor"), F.lit(groups)).alias("grp")
    # some groups a task, so that tasks stay even
    tasks = max(1, min(groups // 4, 8 * int(pieces.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    return pieces.select("*", grp).repartition(tasks, "grp").groupBy("grp").applyInArrow(run, "k long, tag int, start int, n int")


def marks(docs: DataFrame, unit: Unit, index: Callable, keep_first: bool) -> DataFrame:
    """Runs of windows to remove: k, tag, start, n, where docs come from `keyed`.

    keep_first: the earliest window of equals (by k, tag, start) stays; else all of them go.
    index(pieces, order, judged, unit, keep_first): yields (piece number, first window, number of windows) of windows that repeat.
    """
    # written, so that a join with it can be split where an anchor is common
    repeated = cut(anchors(docs, unit).groupBy("anchor").agg(F.count("*").alias("times")).where("times > 1").select("anchor"), f"{unit.name}-anchors")
    live, out = cut(segment_rows(docs, unit).join(repeated, "anchor"), f"{unit.name}-live", clean=True), None
    for level in range(len(unit.grams)):
        kinds = live.groupBy("anchor", "content").agg(F.count("*").alias("times"), F.min(F.struct("k", "tag", "start")).alias("first"), F.max("n").alias("n"), F.max("judged").alias("judged"))
        kinds = cut(kinds, f"{unit.name}-kinds")
        copies = kinds.where("times > 1").select("anchor", "content", "first")
        whole = live.where("judged").join(copies, ["anchor", "content"])
        if keep_first:
            whole = whole.where(F.struct("k", "tag", "start") != F.col("first"))
        whole = whole.select("k", "tag", "start", "n")
        out = whole if out is None else out.unionAll(whole)

        # a segment of which there are copies is a partner for others; with keep_first its first copy may go as well
        judged = F.lit(True) if keep_first else (F.col("times") == 1) & F.col("judged")
        kinds = kinds.withColumn("judged", judged)
        per_anchor = kinds.groupBy("anchor").agg(F.count("*").alias("distinct"), F.max("judged").alias("any"), F.sum(F.col("n") + (unit.window - 1)).alias("symbols"))
        hot = (F.col("symbols") * unit.symbol_bytes > GROUP_BYTES) if level + 1 < len(unit.grams) else F.lit(False)
        some = per_anchor.where("distinct > 1 and any").select("anchor", hot.alias("hot"))
        open_ = cut(kinds.join(some, "anchor").select("anchor", "first.k", "first.tag", "first.start", "n", "judged", "hot"), f"{unit.name}-open")
        size = F.sum(F.when(~F.col("hot"), F.col("n") + (unit.window - 1)))
        sums = open_.agg(size.alias("symbols"), F.max("hot").alias("hot")).first()
        if sums["symbols"]:
            groups = max(1, -(-int(sums["symbols"]) * unit.symbol_bytes // GROUP_BYTES))
            found = indexed(fetched(docs, open_.where(~F.col("hot")), unit), unit, index, keep_first, groups)
            out = out.unionAll(cut(found, f"{unit.name}-near", clean=True))
        if not sums["hot"]:
            break
        live = cut(parted(fetched(docs, open_.where("hot"), unit), unit, unit.grams[level + 1]), f"{unit.name}-live", clean=True)
    return out


def per_document(found: DataFrame) -> DataFrame:
    return found.groupBy("k", "tag").agg(F.collect_list("start").alias("starts"), F.collect_list("n").alias("ns"))  # within one document


def removals(docs: DataFrame, unit: Unit, index: Callable, keep_first: bool) -> DataFrame:
    """Every document with its text and the runs of windows to remove (starts, ns); null lists if there are none.

    Only documents that have something to remove, by a screen of their hashes, take part in the shuffle.
    """
    named = keyed(docs)
    found = cut(per_document(marks(named, unit, index, keep_first)), f"{unit.name}-found", clean=True)
    on, keys = [F.col("k"), F.col("tag")], ["k", "tag"]
    some = concerned(named, on, found, keys).join(found, keys, "left").select("doc_id", "text", "starts", "ns")
    free = concerned(named, on, found, keys, anti=True).select("doc_id", "text", F.lit(None).cast("array<int>").alias("starts"), F.lit(None).cast("array<int>").alias("ns"))
    return some.unionAll(free)


def cover(starts: np.ndarray, ns: np.ndarray, window: int) -> list[tuple[int, int]]:
    """Maximal runs of symbols that the windows cover."""
    out: list[list[int]] = []
    for i in np.argsort(starts, kind="stable").tolist():
        a, b = int(starts[i]), int(starts[i] + ns[i] - 1 + window)
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


# ---------------------------------------------------------------------------------------------
# Sorting suffixes


def sort_suffixes(symbols: np.ndarray, depth: int | None = None) -> tuple[np.ndarray, list[tuple[int, np.ndarray]]]:
    """Prefix doubling. Returns (rank of each suffix, [(d, ranks by the first d symbols)]); ranks are places of the first
    suffix of a group of equals. Stops when all suffixes differ or, if depth is given, once d reaches it.

    Each round sorts only suffixes that still have an equal. symbols: non-negative integers below 2^32.
    """
    n = len(symbols)
    bits = max(1, int(symbols.max(initial=0) + 1).bit_length())
    # the first round takes as many symbols as fit one integer; 0 stands for the end
    d = max(1, min(63 // bits, 4, depth or 4))
    key = np.zeros(n, np.int64)
    for k in range(d):
        key <<= bits
        key[: n - k] |= symbols[k:] + 1
    order = np.argsort(key)
    s = key[order]
    rank = np.zeros(n + 1, np.int64)
    new = np.empty(n, bool)
    new[:1] = True
    new[1:] = s[1:] != s[:-1]
    rank[order] = np.maximum.accumulate(np.where(new, np.arange(n), 0)) + 1  # 0 is the end
    levels = [(1, np.append(symbols, -1)), (d, rank.copy())]
    while depth is None or d < depth:
        step = d if depth is None else min(d, depth - d)
        sizes = np.bincount(rank[:n], minlength=n + 2)
        active = np.flatnonzero(sizes[rank[:n]] > 1)
        if not len(active):
            break
        r1, r2 = rank[active], rank[np.minimum(active + step, n)]
        o = np.argsort(r1 << 32 | r2)
        a, r1, r2 = active[o], r1[o], r2[o]
        idx = np.arange(len(a))
        old, both = np.empty(len(a), bool), np.empty(len(a), bool)
        old[0] = both[0] = True
        old[1:] = r1[1:] != r1[:-1]
        both[1:] = old[1:] | (r2[1:] != r2[:-1])
        fresh = r1 + np.maximum.accumulate(np.where(both, idx, 0)) - np.maximum.accumulate(np.where(old, idx, 0))
        rank[a] = fresh
        d += step
        levels.append((d, rank.copy()))
    return rank[:n], levels


def common_prefixes(a: np.ndarray, b: np.ndarray, levels: list[tuple[int, np.ndarray]], n: int) -> np.ndarray:
    """Lengths of the common prefixes of suffix pairs of n symbols, from the ranks by prefix length that `sort_suffixes` gives."""
    a, b, total = a.copy(), b.copy(), np.zeros(len(a), np.int64)
    for d, rank in reversed(levels):
        while True:
            same = (rank[np.minimum(a, n)] == rank[np.minimum(b, n)]) & (a < n) & (b < n)
            if not same.any():
                break
            a[same] += d
            b[same] += d
            total[same] += d
    return total


def joined(pieces: list[np.ndarray], top: int) -> tuple[np.ndarray, np.ndarray]:
    """Pieces one after another, each followed by an end symbol of its own (top and above), and where each begins."""
    size = sum(len(p) + 1 for p in pieces)
    out, begin, at = np.empty(size, np.int64), np.empty(len(pieces) + 1, np.int64), 0
    for i, p in enumerate(pieces):
        begin[i] = at
        out[at : at + len(p)] = p
        out[at + len(p)] = top + i
        at += len(p) + 1
    begin[-1] = at
    return out, begin


def runs_of(flags: np.ndarray, begin: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """(piece, first place in it, length) of the runs of set flags; ends of pieces are never set."""
    edge = np.diff(np.concatenate(([0], flags.astype(np.int8), [0])))
    a, b = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    piece = np.searchsorted(begin, a, side="right") - 1
    yield from zip(piece.tolist(), (a - begin[piece]).tolist(), (b - a).tolist(), strict=True)
