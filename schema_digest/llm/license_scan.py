"""Licence scan: sparse TF-IDF cosine of files and headers to templates, and inheritance from the nearest ancestor directory.

Words are `[a-z0-9]+([.-][a-z0-9]+)*` after lower-casing A-Z. Every line of a file and the whole file (if it has at most twice
the words of the longest template) are compared with all templates as sparse TF-IDF vectors, whose document frequencies
are taken over the templates; windows of as many words as a template has, across lines, are compared with that template. Windows start at
every eighth of their length (at every word if they are short). A cosine is at most the norm of the template's weights in
the words it shares, so texts, lines and windows whose words can't add up to LEAST are passed over. The templates are short notices, SPDX header
forms, licence texts and headers (FORMS); of the long texts of the GPL family, Apache, MPL and CC the title and the
header. A file's own licence is that of its best part, if the cosine reaches LEAST. Directories get the licence of their licence files (LICENSE, LICENCE, COPYING,
NOTICE, UNLICENSE, with any ending), and a file without a licence of its own inherits that of the nearest directory above it:
its path is joined, ancestor by ancestor, to the directories, and the deepest match is taken.

Plan: one pass over the texts, whose narrow result is checkpointed; one shuffle of paths by directory (the licensed directories are the other side, so a
directory that holds a third of all files is split like any skewed join), and one by file.

Defined cases: a null or empty text has no licence of its own; a null path has no ancestors; of equally similar templates the first by name is
taken, of several licence files in one directory the one of the highest cosine, then the first by name; rows that
share a path are files of their own.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, carried, checkpointed, with_row
from .kernels import LOWER, buffers, runs_of, slices, word_hashes

LEAST = 0.6
#: Short notices as files carry them, by SPDX name; fixed values.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted under the BSD 3-Clause License.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License, CC BY 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0, Creative Commons Attribution NonCommercial.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted under the ISC License.",
    "MIT": "Released under the MIT License.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "Proprietary": "All rights reserved.",
}
_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. """
_MIT_AS_IS = """THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_BSD2 = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. """
_BSD3 = """3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. """


def _gnu(name: str, version: str) -> str:
    return f"This program is free software; you can redistribute it and/or modify it under the terms of the GNU {name} as published by the Free Software Foundation; either version {version} of the License, or (at your option) any later version."


#: Further templates by SPDX name: licence texts, headers and titles.
FORMS = {
    "Apache-2.0": ("Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0", "Apache License Version 2.0, January 2004"),
    "BSD-2-Clause": (_BSD2,),
    "BSD-3-Clause": (_BSD2 + _BSD3, _BSD3),
    "CC-BY-4.0": ("Creative Commons Attribution 4.0 International Public License",),
    "CC-BY-NC-4.0": ("Creative Commons Attribution-NonCommercial 4.0 International Public License",),
    "GPL-2.0": (_gnu("General Public License", "2"), "GNU GENERAL PUBLIC LICENSE Version 2, June 1991"),
    "GPL-3.0": (_gnu("General Public License", "3"), "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    "ISC": ("Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",),
    "LGPL-2.1": (_gnu("Lesser General Public License", "2.1"), "GNU LESSER GENERAL PUBLIC LICENSE Version 2.1, February 1999"),
    "LGPL-3.0": (_gnu("Lesser General Public License", "3"), "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    "MIT": (_MIT + _MIT_AS_IS, _MIT, _MIT_AS_IS),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.", "Mozilla Public License Version 2.0"),
}
_SPDX = "SPDX-License-Identifier: "
_WORD = re.compile(r"[a-z0-9]+(?:[.-][a-z0-9]+)*")
_FILE = r"(?i)(^|/)(licen[cs]e|copying|notice|unlicense)[^/]*$"


_LETTER, _JOINER = np.zeros(256, bool), np.zeros(256, bool)
_LETTER[48:58] = _LETTER[97:123] = True
_JOINER[[45, 46]] = True


def hashed_words(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash and first byte of each word, first word of each row and their number) of a batch of texts."""
    flat = LOWER[flat]
    letter = _LETTER[flat]
    before, after = np.append(False, letter[:-1])[: len(flat)], np.append(letter[1:], False)[: len(flat)]
    edges = offsets[1:-1]
    before[edges[edges < len(flat)]] = False
    after[edges[edges > 0] - 1] = False
    starts, ends, first = runs_of(letter | (_JOINER[flat] & before & after), offsets)
    return word_hashes(flat, starts, ends), starts, first


class Templates:
    """The templates as rows of TF-IDF weights over their words."""

    def __init__(self, templates: dict[str, str], least: float = LEAST, forms: dict[str, tuple[str, ...]] | None = None):
        named = sorted([*templates.items(), *((n, t) for n, own in (forms or {}).items() for t in (*own, *(_SPDX + n + x for x in (("", "-only", "-or-later") if "GPL" in n else ("",)))))])
        self.names, self.least = [n for n, _ in named], least
        raw = [t.encode() for _, t in named]
        hashes, _, first = hashed_words(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64))
        self.vocabulary = np.unique(hashes)
        code = np.searchsorted(self.vocabulary, hashes)
        self.lengths = np.diff(first)
        tf = np.zeros((len(named), len(self.vocabulary)))
        np.add.at(tf, (np.repeat(np.arange(len(named)), self.lengths), code), 1)
        self.idf = np.log((1 + len(named)) / (tf > 0).sum(0))
        #: of a word that no template has
        self.missing = float(np.log(1 + len(named)))
        weight = np.where(tf > 0, 1 + np.log(np.maximum(tf, 1)), 0) * self.idf
        self.weight = weight / np.linalg.norm(weight, axis=1, keepdims=True)
        #: what each word can add to the square of a cosine with each template; the last row is of unknown words
        self.adds = np.append(self.weight**2, np.zeros((len(named), 1)), axis=1).T.copy()

    def codes(self, hashes: np.ndarray) -> np.ndarray:
        """The number of each word, or that of none (the size of the vocabulary)."""
        at = np.minimum(np.searchsorted(self.vocabulary, hashes), len(self.vocabulary) - 1)
        return np.where(self.vocabulary[at] == hashes, at, len(self.vocabulary))

    def cosines(self, hashes: np.ndarray) -> np.ndarray:
        """Of one part with all templates."""
        own, count = np.unique(hashes, return_counts=True)
        code = self.codes(own)
        weight = (1 + np.log(count)) * np.append(self.idf, self.missing)[code]
        known = code < len(self.vocabulary)
        return self.weight[:, code[known]] @ weight[known] / np.linalg.norm(weight)

    def best(self, hashes: np.ndarray, code: np.ndarray, line: np.ndarray, likely: np.ndarray, known: dict) -> tuple[str | None, float, int | None]:
        """(name, cosine, line of its first word) of the best part of a text with these words; likely: the templates that it can match."""
        found: tuple = (None, 0.0, None)

        def compare(a: int, b: int, only: int | None = None) -> None:
            nonlocal found
            key = (hashes[a:b].tobytes(), only)
            if key not in known:
                if len(known) > 10_000:
                    known.clear()
                c = self.cosines(hashes[a:b])
                t = int(c.round(12).argmax()) if only is None else only
                known[key] = (self.names[t], float(c[t]))
            name, cosine = known[key]
            if cosine >= self.least and cosine > found[1] + 1e-12:
                found = (name, cosine, int(line[a]))

        n, enough = len(code), self.least**2 - 1e-9
        reach = np.concatenate([np.zeros((1, len(likely))), np.cumsum(self.adds[code[:, None], likely], axis=0)])
        lead = np.flatnonzero(np.append(True, line[1:] != line[:-1]))
        end = np.append(lead[1:], n)
        for x in np.flatnonzero((reach[end] - reach[lead] >= enough).any(1)):
            compare(int(lead[x]), int(end[x]))
        if n <= 2 * self.lengths.max():
            compare(0, n)
        for j, t in enumerate(likely):
            size = int(self.lengths[t])
            if size <= n:
                starts = np.unique(np.append(np.arange(0, n - size + 1, max(1, size // 8)), n - size))
                for s in starts[reach[starts + size, j] - reach[starts, j] >= enough].tolist():
                    compare(s, s + size, int(t))
        return found


def own_licenses(files: DataFrame, keep: list[str] | None = None, templates: dict[str, str] | None = None, least: float = LEAST) -> DataFrame:
    """Each file's row, its own license (or null), the cosine and the line it was found in (from 0)."""
    index = Templates(templates, least) if templates else Templates(TEMPLATES, least, FORMS)
    frame = carried(files, keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("row", pa.null()), ("own_license", pa.string()), ("similarity", pa.float64()), ("line", pa.int64())])
        known: dict[tuple, tuple] = {}
        for b in slices(batches):
            flat, offsets = buffers(b.column(1))
            hashes, starts, first = hashed_words(flat, offsets)
            code = index.codes(hashes)
            out: list[tuple] = [(None, 0.0, None)] * b.num_rows
            breaks = np.flatnonzero(flat == 10)
            # the distinct words that a text shares with the templates
            shared = np.flatnonzero(code < len(index.vocabulary))
            pairs = np.unique((np.searchsorted(first, shared, "right") - 1) * len(index.vocabulary) + code[shared])
            row, lead = np.unique(pairs // len(index.vocabulary), return_index=True)
            most = np.add.reduceat(index.adds[pairs % len(index.vocabulary)], lead, axis=0) if len(row) else np.zeros((0, len(index.names)))
            able = most >= least**2 - 1e-9
            for i, likely in zip(row[able.any(1)], able[able.any(1)], strict=True):
                own = slice(first[i], first[i + 1])
                line = np.searchsorted(breaks, starts[own]) - np.searchsorted(breaks, offsets[i])
                out[i] = index.best(hashes[own], code[own], line, np.flatnonzero(likely), known)
            yield batch(schema, b.column(0), *[[o[i] for o in out] for i in range(3)])

    return frame.mapInArrow(run, with_row(frame, "own_license string", "similarity double", "line long"))


def parent(path):
    return F.regexp_replace(path, r"/?[^/]*$", "")


def inherited(files: DataFrame) -> DataFrame:
    """Adds, to rows with `key` (unique), `path` and `own_license`, inherited_from and license: own, else that of the nearest licensed directory above."""
    files = checkpointed(files)  # read three times below, while the pass over the texts is to run once
    giver = files.where(F.col("own_license").isNotNull() & F.col("path").rlike(_FILE))
    directories = giver.groupBy(parent(F.col("path")).alias("directory")).agg(F.min(F.struct((-F.col("similarity")).alias("s"), F.col("own_license").alias("license"))).getField("license").alias("directory_license"))
    # ancestors: every prefix that ends before a slash, and the root
    parts = F.split(F.col("path"), "/")
    above = F.transform(F.sequence(F.lit(0), F.size(parts) - 1), lambda i: F.array_join(F.slice(parts, 1, i), "/"))
    needy = files.where(F.col("own_license").isNull() & F.col("path").isNotNull()).select("key", F.explode(above).alias("directory"))
    nearest = needy.join(directories, "directory").groupBy("key").agg(F.max(F.struct(F.length("directory").alias("depth"), "directory", "directory_license")).alias("from"))
    out = files.join(nearest, "key", "left")
    return out.withColumn("inherited_from", F.col("from.directory")).withColumn("license", F.coalesce("own_license", "from.directory_license")).drop("from")


def query(spark, sf_dir: str) -> DataFrame:
    """The documents as files: doc_id n of source s is s/n div 100/n, and where 10 divides n it is a licence file of its directory, LICENSE-n."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = own_licenses(docs, ["doc_id", "source"])
    folder = F.concat_ws("/", F.coalesce("row.source", F.lit("unknown")), F.floor(F.col("row.doc_id") / 100).cast("string"))
    name = F.concat(F.when(F.col("row.doc_id") % 10 == 0, F.lit("LICENSE-")).otherwise(F.lit("")), F.col("row.doc_id").cast("string"))
    files = out.select(F.col("row.doc_id").alias("doc_id"), F.xxhash64("row.doc_id", "row.source").alias("key"), F.concat_ws("/", folder, name).alias("path"), "own_license", F.round("similarity", 6).alias("similarity"), "line")
    return inherited(files).drop("key")
