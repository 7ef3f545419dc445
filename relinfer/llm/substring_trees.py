"""Removal of repeated word passages, by suffix trees over prefix groups.

Windows are grouped by a word prefix of variable length: that of the suffix at the window's lowest ranked place (see `repeats`),
which has 4 words, and 8, 14 or 20 where a group outgrows a task's share of memory. Each group's text gets a suffix tree, held
as its sorted suffixes with the lengths that neighbours share. Its internal nodes as deep as a window or deeper are the repeats;
those whose occurrences go on differently on both sides are the maximal ones. Below each topmost deep node the earliest
occurrence stays and the windows of all others go.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .repeats import Unit, common_prefixes, cover, joined, removals, runs_of, sort_suffixes
from .shared import SPACED_WORDS, Texts, word_bounds, word_codes

#: Words of a window.
WINDOW = 20
#: Words of the prefixes that groups are told by.
PREFIXES = (4, 8, 14, WINDOW)


@dataclass
class Node:
    """An internal node: how many symbols its leaves share, and its leaves, which are places lo to hi of the sorted suffixes."""

    depth: int
    lo: int
    hi: int


class SuffixTree:
    """The deep part of a suffix tree of some sequences, each of which ends with a symbol of its own."""

    def __init__(self, text: np.ndarray, depth: int):
        """depth: symbols that the leaves of a node share at least."""
        self.text, self.depth, n = text, depth, len(text)
        rank, levels = sort_suffixes(text)
        self.suffix = np.empty(n, np.int64)
        self.suffix[rank - 1] = np.arange(n)
        #: what each sorted suffix shares with the one before it
        self.shared = np.append(0, common_prefixes(self.suffix[:-1], self.suffix[1:], levels, n)) if n else np.zeros(0, np.int64)

    def topmost(self) -> tuple[np.ndarray, np.ndarray]:
        """Leaves of the topmost deep nodes, node by node: (places in the text, number of each one's node)."""
        edge = np.diff(np.concatenate(([0], (self.shared >= self.depth).astype(np.int8), [0])))
        lo, hi = np.flatnonzero(edge == 1) - 1, np.flatnonzero(edge == -1)
        node = np.repeat(np.arange(len(lo)), hi - lo)
        return self.suffix[np.arange(len(node)) + np.repeat(lo - np.cumsum(hi - lo) + (hi - lo), hi - lo)], node

    def nodes(self) -> Iterator[Node]:
        """All internal nodes of that depth or more, the lower ones first."""
        deep = np.flatnonzero(self.shared >= self.depth)
        open_: list[Node] = []
        for i in deep.tolist():
            h = int(self.shared[i])
            if open_ and open_[-1].hi < i:  # another topmost node begins
                yield from reversed(open_)
                open_ = []
            lo = i - 1
            while open_ and open_[-1].depth > h:
                done = open_.pop()
                lo = done.lo
                yield done
            if not open_ or open_[-1].depth < h:
                open_.append(Node(h, lo, i))
            for n in open_:
                n.hi = i + 1
        yield from reversed(open_)

    def maximal_repeats(self) -> Iterator[tuple[int, np.ndarray]]:
        """(length, sorted places) of every repeat that is not part of a longer one at all its places."""
        for n in self.nodes():
            at = np.sort(self.suffix[n.lo : n.hi])
            if at[0] == 0 or len(np.unique(self.text[at - 1])) > 1:
                yield n.depth, at


def _index(pieces: list[bytes], order: np.ndarray, judged: np.ndarray, unit: Unit, keep_first: bool) -> Iterator[tuple[int, int, int]]:
    known: dict[bytes, int] = {}
    words = [np.array([known.setdefault(w, len(known)) for w in p.split(b" ")], np.int64) for p in pieces]
    text, begin = joined(words, len(known))
    places, node = SuffixTree(text, unit.window).topmost()
    gone = np.zeros(len(text), bool)
    if len(places):
        piece = np.searchsorted(begin, places, side="right") - 1
        # earliest leaf of each node: by document, then by place
        o = np.lexsort((places - begin[piece], order[piece], node))
        node, places = node[o], places[o]
        later = np.zeros(len(o), bool)
        later[1:] = node[1:] == node[:-1]
        gone[places[later]] = True
    yield from runs_of(gone, begin)


def _symbols(t: Texts) -> tuple[np.ndarray, np.ndarray]:
    starts, ends, first = word_bounds(t, SPACED_WORDS)
    return word_codes(t.buf, starts, ends), first


def _plain(t: Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Words with one blank after each (none between the last of a text and the first of the next, if nothing is there)."""
    starts, ends, _ = word_bounds(t, SPACED_WORDS)
    keep = SPACED_WORDS[t.buf]
    word = keep.copy()
    keep[ends[ends < len(keep)]] = True
    begin = np.cumsum(keep)[starts] - 1 if len(starts) else starts
    return np.where(word, t.buf, np.uint8(0x20))[keep], begin, begin + (ends - starts)


def _pieces(text: bytes, spans: list[tuple[int, int]]) -> list[bytes]:
    words = text.split()
    return [b" ".join(words[a:b]) for a, b in spans]


WORDS = Unit("words", WINDOW, PREFIXES, _symbols, _plain, _pieces, 8, False)


def digest(docs: DataFrame, unit: Unit = WORDS) -> DataFrame:
    """Per document: doc_id, n_words, n_removed, kept_sha256.

    Null text has no words. Rows that repeat (same id and text) are one document given twice and get one verdict; rows with one
    id and different texts are different documents, in the order of a text hash. A null id comes before all others.
    """
    window = unit.window

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for i in range(b.num_rows):
                words = (b.column("text")[i].as_py() or "").encode().split()
                n, removed = len(words), 0
                if starts := b.column("starts")[i].as_py():
                    for x, y in reversed(cover(np.array(starts), np.array(b.column("ns")[i].as_py()), window)):
                        del words[x:y]
                        removed += y - x
                out.append((n, removed, hashlib.sha256(b" ".join(words)).hexdigest()))
            cols = list(zip(*out, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array(c, pa.int64()) for c in cols[:2]), pa.array(cols[2], pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return removals(docs, unit, _index, keep_first=True).mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def clean(docs: DataFrame, unit: Unit = WORDS) -> DataFrame:
    """doc_id and the text of the words that are left, with one blank between them (null stays null)."""
    window = unit.window

    @F.udf("string")
    def left(text: str | None, starts: list[int] | None, ns: list[int] | None) -> str | None:
        if text is None or not starts:
            return text
        words = text.encode().split()
        for x, y in reversed(cover(np.array(starts), np.array(ns), window)):
            del words[x:y]
        return b" ".join(words).decode()

    return removals(docs, unit, _index, keep_first=True).select("doc_id", left("text", "starts", "ns").alias("text"))
