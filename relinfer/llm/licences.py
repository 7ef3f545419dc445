"""Licence scans: sparse TF-IDF cosine of texts to licence templates, then inheritance from the nearest ancestor directory.

Templates are one-sentence notices, the standard headers of source files, and full licence texts. Every file as a whole, each
of its lines, and every stretch of as many words as a template has (across line breaks and inside long lines) is compared with
the templates by the cosine of TF-IDF vectors of words; word frequencies are counted over the whole corpus, in a table of a
fixed size. A template is compared only where enough of its weight lies on words that the file has at all, which bounds the
cosine of anything in it. A file that says nothing itself takes the licence of the nearest directory above it that has one: paths are joined with the directories of licence
files, level by level of their ancestors, and the deepest wins.
"""

from __future__ import annotations

from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .decontaminate import SMALL, WORD_BYTES
from .near_duplicates import _KEEP, _ROWS, document_frequencies, idf_table, shingles, weights
from .shared import U64, Rolling, cut, text_runs, word_bounds, word_codes

#: Notices of common licences, as fixed values.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted under the BSD 3-Clause License.",
    "CC-BY-4.0": "Licensed under CC BY 4.0, a Creative Commons Attribution International License.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC0-1.0": "Dedicated to the public domain under CC0 1.0 Universal.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "LGPL-3.0": "This library is licensed under the GNU Lesser General Public License, version 3.",
    "MIT": "Released under the MIT License.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, version 2.0.",
}
_GNU = (
    "This {what} is free software; you can redistribute it and/or modify it under the terms of the GNU {kind} Public License as published by the Free Software Foundation; "
    "either version {version} of the License, or (at your option) any later version. This {what} is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; "
    "without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU {kind} Public License for more details."
)
#: Standard headers of source files and sites.
HEADERS = (
    (
        "Apache-2.0",
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at '
        "http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "
        '"AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    ),
    ("BSD-2-Clause", "Use of this source code is governed by the BSD 2-Clause License that can be found in the LICENSE file."),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file."),
    ("AGPL-3.0", _GNU.format(what="program", kind="Affero General", version=3)),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-NC-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    ("CC-BY-NC-ND-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial-NoDerivatives 4.0 International License."),
    ("CC-BY-NC-SA-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial-ShareAlike 4.0 International License."),
    ("CC-BY-ND-4.0", "This work is licensed under a Creative Commons Attribution-NoDerivatives 4.0 International License."),
    ("CC-BY-SA-4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    ("GPL-2.0", _GNU.format(what="program", kind="General", version=2)),
    ("GPL-3.0", _GNU.format(what="program", kind="General", version=3)),
    ("LGPL-2.1", _GNU.format(what="library", kind="Lesser General", version="2.1")),
    ("LGPL-3.0", _GNU.format(what="library", kind="Lesser General", version=3)),
    ("MIT", "Use of this source code is governed by an MIT-style license that can be found in the LICENSE file or at https://opensource.org/licenses/MIT."),
    (
        "MPL-2.0",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    ),
)
#: Full texts, one file a licence; only the driver reads them.
TEXTS = Path(__file__).parent / "licence_texts"
#: Cosine from which a file, a line or a stretch of words counts as a notice.
THRESHOLD = 0.8
#: Bits of the hashed word frequencies.
DF_BITS = 16
LICENCE_FILE = r"(?i)^(un)?licen[cs]e|^copying|^notice"


def lines_of_html(html: Column) -> Column:
    """Text lines of a page: markup is dropped, blocks end lines."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " ")
    broken = F.regexp_replace(bare, r"(?i)<(/?(p|div|h[1-6]|li|ul|ol|tr|table|article|footer|header|nav|section|body|title)|br)\b[^>]*>", "\n")
    return F.regexp_replace(broken, r"<[^>]*>", "")


def path_of_url(url: Column) -> Column:
    """host/path of a URL in small letters for the host, without scheme, query, fragment and closing slash."""
    rest = F.regexp_replace(F.regexp_replace(url, r"[?#].*$", ""), r"^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.lower(F.regexp_extract(rest, r"^[^/]*", 0))
    return F.regexp_replace(F.concat(host, F.regexp_replace(rest, r"^[^/]*", "")), r"/+$", "")


def all_templates() -> list[tuple[str, str]]:
    """(licence, text) of notices, headers and full texts, by licence."""
    full = [(p.stem, p.read_text()) for p in TEXTS.glob("*.txt")]
    return sorted([*TEMPLATES.items(), *HEADERS, *full])


def best_stretch(h: np.ndarray, u: np.ndarray, t: np.ndarray, length: int) -> float:
    """Highest cosine to a template of any `length` words in a row (all, if there are fewer).

    h: hashes of words in their order, u: their idf, t: their weights in the template's unit vector.
    """
    n, length = len(h), min(length, len(h))
    dot = np.append(0.0, np.cumsum(t * u))
    dot = dot[length:] - dot[: n - length + 1]
    # a word's places, in order: how often it stands in a stretch is a difference of two of them
    ids = np.unique(h, return_inverse=True)[1].astype(np.int64)
    places = np.sort(ids * (n + 1) + np.arange(n))

    def count(at: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        key = ids[at] * (n + 1)
        return np.searchsorted(places, key + hi) - np.searchsorted(places, key + lo)

    begin = np.arange(n - length)
    leaves = u[begin] ** 2 * (2 * count(begin, begin, begin + length) - 1)
    enters = u[begin + length] ** 2 * (2 * count(begin + length, begin + 1, begin + length) + 1)
    head = np.arange(length)
    first = (u[:length] ** 2 * (2 * count(head, np.zeros(length, np.int64), head) + 1)).sum()
    square = first + np.append(0.0, np.cumsum(enters - leaves))
    return float((dot / np.sqrt(np.maximum(square, 1e-9))).max())


def notices(files: DataFrame, threshold: float = THRESHOLD, templates: dict[str, str] | None = None) -> DataFrame:
    """One row per file (file_id, path, text): file_id, path, own_licence and own_score of what fits a template best in it, null and 0 below the threshold.

    Null or empty text has no words.
    """
    named = sorted(templates.items()) if templates else all_templates()
    names = [k for k, _ in named]
    n = files.count()
    idf = idf_table(document_frequencies(files, DF_BITS, shingle=1), n)
    row, h, times = _rows_of([x.encode() for _, x in named])
    w = weights(h, times, idf)
    length = np.sqrt(np.bincount(row, w * w, len(names)))
    words = np.unique(h)
    # one row a word of the templates, one column a template: as small as the templates
    matrix = np.zeros((len(words), len(names)))
    matrix[np.searchsorted(words, h), row] = w / np.maximum(length[row], 1e-9)
    sizes = np.bincount(row, times, len(names)).astype(np.int64)
    shared = files.sparkSession.sparkContext.broadcast((idf, words, matrix, sizes))

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idf, words, matrix, sizes = shared.value

        def cosines(row: np.ndarray, h: np.ndarray, times: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
            """Cosines of k texts to the templates, and what part of a template's squared length their words have."""
            w = weights(h, times, idf)
            size = np.sqrt(np.bincount(row, w * w, k))
            place = np.minimum(np.searchsorted(words, h), len(words) - 1)
            known = np.flatnonzero(words[place] == h)
            cosine, part = np.zeros((k, matrix.shape[1])), np.zeros((k, matrix.shape[1]))
            if len(known):
                begin = np.flatnonzero(np.append(True, row[known][1:] != row[known][:-1]))
                at, m = row[known][begin], matrix[place[known]]
                cosine[at] = np.add.reduceat(m * w[known, None], begin)
                part[at] = np.add.reduceat(m * m, begin)
            return cosine / np.maximum(size, 1e-9)[:, None], part

        for b in batches:
            best, score = np.zeros(b.num_rows, np.int64), np.zeros(b.num_rows)

            def take(f: int, k: int, value: float) -> None:
                if value >= threshold and value > score[f]:
                    best[f], score[f] = k, value

            for t in text_runs(b.column("text"), rows=_ROWS):
                whole, part = cosines(*shingles(t, 1), t.hi - t.lo)
                # no stretch of a file comes nearer than all the file's words would
                hopeful = part >= threshold**2 * (1 - 1e-9)
                if not hopeful.any():
                    continue
                starts, ends, first = word_bounds(t, WORD_BYTES)
                h = Rolling(word_codes(SMALL[t.buf], starts, ends)).every(1) >> U64(64 - _KEEP)  # as shingles() has them
                for i in np.flatnonzero(hopeful.any(axis=1)):
                    f = t.lo + i
                    hs = h[first[i] : first[i + 1]]
                    u = weights(hs, np.ones(len(hs)), idf).astype(np.float64)
                    place = np.minimum(np.searchsorted(words, hs), len(words) - 1)
                    known = words[place] == hs
                    lines = [x for x in t.raw(i).split(b"\n") if x.strip()]
                    line, _ = cosines(*_rows_of(lines), len(lines))
                    for k in np.flatnonzero(hopeful[i]):
                        take(f, k, line[:, k].max(initial=0.0))
                        take(f, k, whole[i, k])
                        take(f, k, best_stretch(hs, u, matrix[place, k] * known, int(sizes[k])))
            yield pa.RecordBatch.from_arrays(
                [b.column("file_id"), b.column("path"), pa.array([names[k] if s else None for k, s in zip(best, score, strict=True)], pa.string()), pa.array(score)],
                names=["file_id", "path", "own_licence", "own_score"],
            )

    return files.select("file_id", "path", "text").mapInArrow(scan, "file_id long, path string, own_licence string, own_score double")


def _rows_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """shingles() of single words for any number of texts."""
    parts = [(t.lo, *shingles(t, 1)) for t in text_runs(pa.array(texts, pa.binary()), rows=_ROWS)]
    if not parts:
        z = np.zeros(0, np.int64)
        return z, z.astype(U64), z
    return tuple(np.concatenate(x) for x in zip(*[(lo + row, h, times) for lo, row, h, times in parts], strict=True))


def parent(path: Column) -> Column:
    return F.when(F.instr(path, "/") > 0, F.regexp_replace(path, r"/[^/]*$", ""))


def inherit(found: DataFrame, declares: Column) -> DataFrame:
    """Adds licence and declared_in: a file's own, or that of the nearest directory above in which a file that declares has one.

    declares: whether a file's notice holds for its directory. In a directory the most frequent licence counts, then the
    first by name. Null paths have no directory.
    """
    votes = found.where(declares & F.col("own_licence").isNotNull()).select(parent(F.col("path")).alias("dir"), "own_licence")
    tally = votes.where("dir is not null").groupBy("dir", "own_licence").count()
    chosen = tally.groupBy("dir").agg(F.min(F.struct((-F.col("count")).alias("n"), F.col("own_licence").alias("licence"))).alias("best"))
    declared = cut(chosen.select("dir", F.col("best.licence").alias("dir_licence")), "licence-dirs")
    # every directory is looked up once, however many files it holds
    dirs = found.select(parent(F.col("path")).alias("home")).where("home is not null").distinct()
    parts = F.split("home", "/")
    up = dirs.select("home", F.posexplode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda n: F.array_join(F.slice(parts, F.lit(1), n), "/"))).alias("depth", "dir"))
    nearest = up.join(declared, "dir").groupBy("home").agg(F.max(F.struct("depth", "dir", "dir_licence")).alias("near"))
    nearest = nearest.select("home", F.col("near.dir").alias("declared_in"), F.col("near.dir_licence").alias("dir_licence"))
    out = found.withColumn("home", parent(F.col("path"))).join(nearest, "home", "left")
    own = F.col("own_licence").isNotNull()
    return out.select(
        "file_id", "path", "own_licence", "own_score", F.coalesce("own_licence", "dir_licence").alias("licence"), F.when(~own, F.col("declared_in")).alias("declared_in")
    )


def scan(files: DataFrame, declares: Column | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """notices and inherit for (file_id, path, text). By default licence files declare, told by their names. An empty table gives no rows."""
    named = F.regexp_extract("path", r"[^/]*$", 0).rlike(LICENCE_FILE)
    found = cut(notices(files, threshold), "licence-notices")
    return inherit(found, named if declares is None else declares)


def of_pages(pages: DataFrame) -> DataFrame:
    """Files from web pages: a site's directories are those of its URLs."""
    return pages.select(F.col("page_id").cast("long").alias("file_id"), path_of_url(F.col("url")).alias("path"), lines_of_html(F.col("html")).alias("text"))
