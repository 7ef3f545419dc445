"""Removal of repeated byte strings, by a run-length index.

Segments whose anchors repeat (see `repeats`) are indexed group by group. Of a group's text the index keeps the runs of its
Burrows-Wheeler transform and, for the two ends of each run, the text place and the length that the suffix there shares with
its neighbour. Where the transform goes on with one byte, that length shrinks by one from a place to the next, so the samples
at run ends give every place's longest match elsewhere: the matching statistics stream over the text without the suffix array.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .repeats import Unit, common_prefixes, cover, joined, removals, runs_of, sort_suffixes
from .shared import BYTE_CODES, Texts

#: Bytes of a window.
WINDOW = 400
#: Bytes of an anchor's gram, and of those that part an anchor which is too common.
GRAMS = (32, 128, 256, WINDOW)


class RunIndex:
    """Run-compressed Burrows-Wheeler transform of a text with samples at run ends.

    The text is a sequence of integers in which every piece ends with a symbol of its own.
    """

    def __init__(self, text: np.ndarray):
        self.size = n = len(text)
        rank, levels = sort_suffixes(text)
        suffix = np.empty(n, np.int64)
        suffix[rank - 1] = np.arange(n)
        bwt = text[suffix - 1]
        head = np.empty(n, bool)
        head[:1] = True
        head[1:] = bwt[1:] != bwt[:-1]
        self.run_starts = np.flatnonzero(head)
        self.run_symbols = bwt[self.run_starts]
        # samples: at a run's head against the suffix before it, at its tail against the one behind it
        at = self.run_starts[1:]
        before, here = suffix[at - 1], suffix[at]
        common = common_prefixes(before, here, levels, n)
        self.head_places, self.head_lengths = self._sorted(np.append(here, suffix[:1]), np.append(common, 0))
        self.tail_places, self.tail_lengths = self._sorted(np.append(before, suffix[-1:]), np.append(common, 0))

    @staticmethod
    def _sorted(places: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        o = np.argsort(places)
        return places[o], lengths[o]

    @property
    def runs(self) -> int:
        return len(self.run_starts)

    def matching_statistics(self, block: int = 1 << 18) -> Iterator[np.ndarray]:
        """Length of the longest match elsewhere of the suffix at each place, in blocks of places."""
        for lo in range(0, self.size, block):
            p = np.arange(lo, min(self.size, lo + block))
            out = np.zeros(len(p), np.int64)
            for places, lengths in ((self.head_places, self.head_lengths), (self.tail_places, self.tail_lengths)):
                j = np.searchsorted(places, p, side="right") - 1
                got = np.where(j >= 0, lengths[j] - (p - places[j]), 0)
                np.maximum(out, got, out=out)
            yield out


def _index(pieces: list[bytes], order: np.ndarray, judged: np.ndarray, unit: Unit, keep_first: bool) -> Iterator[tuple[int, int, int]]:
    text, begin = joined([np.frombuffer(p, np.uint8) for p in pieces], 256)
    long_enough = np.concatenate(list(RunIndex(text).matching_statistics())) >= unit.window
    for piece, at, n in runs_of(long_enough, begin):
        if judged[piece]:
            yield piece, at, n


def _symbols(t: Texts) -> tuple[np.ndarray, np.ndarray]:
    return BYTE_CODES[t.buf], t.off


def _plain(t: Texts) -> tuple[np.ndarray, None, None]:
    return t.buf, None, None


def _pieces(text: bytes, spans: list[tuple[int, int]]) -> list[bytes]:
    return [text[a:b] for a, b in spans]


BYTES = Unit("bytes", WINDOW, GRAMS, _symbols, _plain, _pieces, 1, True)


def digest(docs: DataFrame, unit: Unit = BYTES) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256.

    Null text is empty. Rows that repeat (same id and text) are copies of each other like any two documents; rows with one id
    and different texts are different documents. An empty table gives no rows; other columns are ignored.
    """
    window = unit.window

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for i in range(b.num_rows):
                raw = (b.column("text")[i].as_py() or "").encode()
                starts = b.column("starts")[i].as_py()
                spans = cover(np.array(starts), np.array(b.column("ns")[i].as_py()), window) if starts else []
                h, at = hashlib.sha256(), 0
                for x, y in spans:
                    h.update(raw[at:x])
                    at = y
                h.update(raw[at:])
                out.append((len(raw), sum(y - x for x, y in spans), len(spans), h.hexdigest()))
            cols = list(zip(*out, strict=True)) or [[], [], [], []]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
            )

    return removals(docs, unit, _index, keep_first=False).mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def clean(docs: DataFrame, unit: Unit = BYTES) -> DataFrame:
    """doc_id and the text that is left. A cut may part a character's bytes; the torn ones are dropped from this text form."""
    window = unit.window

    @F.udf("string")
    def left(text: str | None, starts: list[int] | None, ns: list[int] | None) -> str | None:
        if text is None or not starts:
            return text
        raw, at, kept = text.encode(), 0, []
        for x, y in cover(np.array(starts), np.array(ns), window):
            kept.append(raw[at:x])
            at = y
        return b"".join([*kept, raw[at:]]).decode("utf-8", "ignore")

    return removals(docs, unit, _index, keep_first=False).select("doc_id", left("text", "starts", "ns").alias("text"))
