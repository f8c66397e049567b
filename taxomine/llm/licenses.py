"""Licence scan: TF-IDF cosine of licence headers and files to templates, then inheritance from directories.

A header starts at a line with a telling word (a word of the templates other than such common ones that no text could reach the
threshold by them alone) if LOUD of its weight at least lies in words of the templates; a line that reaches the threshold by itself
always does. A header is that line, or that line with those after it as far as telling words
go on, or all from it to the end of its paragraph, or the whole paragraph; every header of the whole text is compared with
short notices. A whole file is also compared with the full texts of licences, wherever enough of its weight lies in their words
for the cosine asked for; a match there goes before headers. A file that is a full licence text, or of whose words a header of its
licence is a good part, counts for its directory; a file without a licence of its own takes that of the nearest ancestor directory that has one.
Of AGPL-3.0 the full text is that of GPL-3.0 under its name; of the CC BY licences only notices are known.

Edge cases: null or empty text has no licence of its own; a null path has no directory and inherits nothing; a path
without a slash lies in the root directory, an ancestor of all; repeated rows are scanned one by one; of several licence
files in a directory the best score wins, then the lower licence name, as of several templates; a very long text is scanned whole, line by
line where telling words stand; an empty table gives an empty result. Extra columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from importlib.resources import files as packaged

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxomine.llm import textkit as tk
from taxomine.session import cut

THRESHOLD, FILE_SHARE = 0.55, 0.25
#: Cosine of a whole file to a full licence text from which it is that licence.
FILE_COSINE = 0.7
#: Share of a line's squared weight in words of templates from which a header may begin there. A cosine of THRESHOLD needs 0.3.
LOUD = 0.25
#: A header that grows line by line ends after so many lines without a telling word.
QUIET_LINES = 3
WORD = re.compile(r"[a-z0-9]+(?:\.[0-9]+)*")
#: Words too common to begin a header, as far as templates allow; see Templates.telling.
COMMON = ("the of and to in a for is be or that with this you may not by from as are have it no on at all has any under following use work file made up version "
          "without person purpose part parties conditions met name neither either fee whom extent").split()  # fmt: skip
# Short notices in customary use, by SPDX identifier.
TEMPLATES = {
    "MIT": [
        "Released under the MIT License.", "Licensed under the MIT License.", "SPDX-License-Identifier: MIT",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction",
    ],
    "Apache-2.0": [
        "Licensed under the Apache License, Version 2.0.", "SPDX-License-Identifier: Apache-2.0",
        "Licensed under the Apache License, Version 2.0; you may not use this file except in compliance with the License. You may obtain a copy of the License at",
    ],
    "GPL-2.0": ["This work is licensed under the GNU General Public License, version 2.", "SPDX-License-Identifier: GPL-2.0", "under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License"],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3.", "SPDX-License-Identifier: GPL-3.0", "under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License"],
    "LGPL-3.0": ["This work is licensed under the GNU Lesser General Public License, version 3.", "SPDX-License-Identifier: LGPL-3.0"],
    "AGPL-3.0": ["This work is licensed under the GNU Affero General Public License, version 3.", "SPDX-License-Identifier: AGPL-3.0"],
    "BSD-3-Clause": ["Released under the BSD 3-Clause License.", "SPDX-License-Identifier: BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met. Neither the name of the copyright holder"],
    "BSD-2-Clause": ["Released under the BSD 2-Clause License.", "SPDX-License-Identifier: BSD-2-Clause"],
    "ISC": ["Released under the ISC License.", "Permission to use, copy, modify, and distribute this software for any purpose with or without fee is hereby granted"],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "Licensed under the Mozilla Public License, version 2.0."],
    "CC0-1.0": ["Released into the public domain under CC0 1.0.", "To the extent possible under law, the author has waived all copyright under CC0"],
    "CC-BY-4.0": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "CC-BY-ND-4.0": ["Licensed under CC BY-ND 4.0.", "This work is licensed under a Creative Commons Attribution-NoDerivatives 4.0 International License."],
    "Proprietary": ["Copyright. All rights reserved.", "All rights reserved. No part may be reproduced without permission."],
}


def words(text: str) -> list[str]:
    return WORD.findall(text.lower())


class Templates:
    """Unit TF-IDF vectors of all notices, by word, so a comparison touches only shared words."""

    def __init__(self, templates: dict[str, list[str]] = TEMPLATES):
        bags = [(name, Counter(words(t))) for name, ts in templates.items() for t in ts]
        df = Counter(w for _, bag in bags for w in bag)
        self.names, self.unseen, self.bags = [n for n, _ in bags], math.log(1 + len(bags)), [bag for _, bag in bags]
        self.idf = {w: math.log((1 + len(bags)) / (1 + n)) + 0.05 for w, n in df.items()}
        self.postings: dict[str, list[tuple[int, float]]] = {}
        for i, (_, bag) in enumerate(bags):
            norm = math.sqrt(sum((n * self.idf[w]) ** 2 for w, n in bag.items()))
            for w, n in bag.items():
                self.postings.setdefault(w, []).append((i, n * self.idf[w] / norm))

    def best(self, text: str) -> tuple[str | None, float, int]:
        """(licence, cosine, words of the text); ties go to the lower name."""
        bag = Bag(self)
        bag.add(text)
        return bag.best()

    def telling(self, least: float = THRESHOLD) -> frozenset[str]:
        """The templates' words without common ones, of which each template keeps so many that a text with none of them
        stays below ``least``: its cosine is at most the share of the template's length that lies in left-out words.
        """
        square = [{w: (n * self.idf[w]) ** 2 for w, n in bag.items()} for bag in self.bags]
        out, gone = set(self.idf), [0.0] * len(square)
        for w in COMMON:
            after = [g + s.get(w, 0.0) for g, s in zip(gone, square, strict=True)]
            if all(g < 0.9 * least**2 * sum(s.values()) for g, s in zip(after, square, strict=True)):
                out.discard(w)
                gone = after
        return frozenset(out)

    def loud(self, line: str, telling: frozenset[str]) -> bool:
        """Whether a header may begin at the line."""
        found = words(line)
        if telling.isdisjoint(found):
            return False
        bag = Counter(found)
        inside = sum((n * self.idf[w]) ** 2 for w, n in bag.items() if w in self.idf)
        return inside >= LOUD * (inside + self.unseen**2 * sum(n * n for w, n in bag.items() if w not in self.idf))

    def headers(self, text: str, telling: frozenset[str]) -> Iterator[tuple[str | None, float, int]]:
        """The best notice for every header of the text; see the module's docstring.

        A paragraph is read from its end, so all headers that reach to its end take one pass.
        """
        for lines, loud in paragraphs(text, self, telling):
            bag = Bag(self)
            for k in range(len(lines) - 1, -1, -1):
                bag.add(lines[k])
                if loud[k]:
                    yield self.growing(lines, loud, k)
                if k < len(lines) - 1 and (loud[k] or k == 0):
                    yield bag.best()

    def growing(self, lines: list[str], loud: list[bool], k: int) -> tuple[str | None, float, int]:
        """The best among the line k alone and with the lines after it one by one."""
        bag, best, quiet = Bag(self), (None, 0.0, 0), 0
        for line, on in zip(lines[k:], loud[k:], strict=True):
            quiet = 0 if on else quiet + 1
            if quiet == QUIET_LINES:
                break
            bag.add(line)
            best = max(best, bag.best(), key=lambda x: x[1])
        return best


class Bag:
    """Words that grow, with their products with all notices."""

    def __init__(self, known: Templates):
        self.known, self.count, self.dots, self.square, self.size = known, Counter(), {}, 0.0, 0

    def add(self, text: str) -> None:
        for w in words(text):
            n, x = self.count[w], self.known.idf.get(w, self.known.unseen)
            self.count[w], self.square, self.size = n + 1, self.square + (2 * n + 1) * x * x, self.size + 1
            for i, y in self.known.postings.get(w, ()):
                self.dots[i] = self.dots.get(i, 0.0) + x * y

    def best(self) -> tuple[str | None, float, int]:
        if not self.dots:
            return None, 0.0, self.size
        norm = math.sqrt(self.square)
        i = min(self.dots, key=lambda i: (-round(self.dots[i] / norm, 9), self.known.names[i]))
        return self.known.names[i], min(1.0, self.dots[i] / norm), self.size


def paragraphs(text: str, known: Templates, telling: frozenset[str]) -> Iterator[tuple[list[str], list[bool]]]:
    """(lines between empty lines, at which of them headers begin), where one of them does."""
    held: list[str] = []
    loud: list[bool] = []
    for line in [*text.split("\n"), ""]:
        if line.strip():
            held.append(line)
            loud.append(known.loud(line, telling))
            continue
        if any(loud):
            yield held, loud
        held, loud = [], []


#: All bytes but ASCII letters and digits.
BETWEEN = np.array([not (i < 128 and chr(i).isalnum()) for i in range(256)])


def hashes(names: list[str]) -> np.ndarray:
    """Hashes of the runs of letters and digits in the names."""
    return tk.words_of(tk.texts_of(pa.array([" ".join(names)])), tk.FOLDED_VALUE, BETWEEN).hash


class Weights:
    """Squared weights of template words by their hashes."""

    def __init__(self, known: Templates):
        plain = [w for w in sorted(known.idf) if "." not in w]
        pairs = dict(zip(hashes(plain).tolist(), plain, strict=True))
        self.names, self.unseen = np.array(sorted(pairs), np.uint64), known.unseen**2
        self.square, self.short = np.array([known.idf[pairs[h]] ** 2 for h in self.names.tolist()]), self.names >> tk.U(20)

    def __call__(self, name: np.ndarray, of: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(known, squared weight); of: shortened names instead of whole ones."""
        of = self.names if of is None else of
        at = np.minimum(np.searchsorted(of, name), len(of) - 1)
        known = of[at] == name
        return known, np.where(known, self.square[at], self.unseen)


class Screen:
    """Which texts need to be read at all, from their words' hashes: those with a line at which a header may begin, and those most of whose
    weight lies in words of full texts. Numbers with points count by their parts here, hence the margins.
    """

    def __init__(self, telling: frozenset[str], notices: Templates, full: Templates):
        self.telling, self.notices, self.full = np.unique(hashes(sorted(telling))), Weights(notices), Weights(full)

    def __call__(self, t: tk.Texts) -> tuple[np.ndarray, np.ndarray]:
        """(a header may begin, may be a full text) by text."""
        w = tk.words_of(t, tk.FOLDED_VALUE, BETWEEN)
        ends = np.cumsum(np.concatenate([[0], t.data == 10]))
        line = ends[w.start] + w.doc  # rises with every line and with every text
        known, weight = self.notices(w.hash)
        n = int(line[-1]) + 1 if len(line) else 0
        tells = np.bincount(line[np.isin(w.hash, self.telling)], minlength=n) > 0
        inside, all_ = (np.bincount(line, x, n) for x in (weight * known, weight))
        lines = tells & (inside >= 0.5 * LOUD * all_)
        loud = np.bincount(w.doc[lines[line]], minlength=len(t)) > 0 if n else np.zeros(len(t), bool)
        # A cosine is at most the root of the weight in known words.
        key = np.sort((w.doc.astype(np.uint64) << tk.U(44)) | (w.hash >> tk.U(20)))
        first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
        count = np.diff(np.concatenate([first, [len(key)]]))
        doc, name = (key[first] >> tk.U(44)).astype(np.int64), key[first] & tk.U((1 << 44) - 1)
        known, square = self.full(name, self.full.short)
        weight = count.astype(float) ** 2 * square
        inside, all_ = (np.bincount(doc, x, len(t)) for x in (weight * known, weight))
        return loud, (inside >= 0.8 * FILE_COSINE**2 * all_) & (all_ > 0)


def full_texts() -> dict[str, list[str]]:
    """Full licence texts by SPDX identifier."""
    texts = {x.name.removesuffix(".txt"): x.read_text("utf-8") for x in packaged("taxomine.llm").joinpath("license_texts").iterdir() if x.name.endswith(".txt")}
    affero = re.sub(r"(?i)GNU General Public", "GNU Affero General Public", texts["GPL-3.0"])
    return {k: [x] for k, x in sorted((texts | {"AGPL-3.0": affero}).items())}


OWN = "doc_id bigint, path string, own_license string, own_score double, n_headers bigint, license_file boolean"


def _scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known, full = Templates(), Templates(full_texts())
    telling = known.telling()
    screen = Screen(telling, known, full)
    for whole_batch in batches:
        for batch in tk.slices(whole_batch):
            n = batch.num_rows
            own, score, count, whole = [None] * n, [0.0] * n, [0] * n, [False] * n
            loud, lawful = screen(tk.texts_of(batch["text"]))
            for i in np.flatnonzero(loud | lawful).tolist():
                text, sizes = batch["text"][i].as_py(), {}
                for name, cosine, m in known.headers(text, telling):
                    count[i] += 1
                    if cosine >= THRESHOLD:
                        sizes[name] = max(sizes.get(name, 0), m)
                        if (-cosine, name) < (-score[i], own[i] or ""):
                            own[i], score[i] = name, cosine
                if own[i] is not None:
                    whole[i] = sizes[own[i]] >= FILE_SHARE * len(words(text))
                if lawful[i]:
                    name, cosine, _ = full.best(text)
                    if cosine >= FILE_COSINE:
                        own[i], score[i], whole[i] = name, cosine, True
            yield pa.RecordBatch.from_arrays([batch["doc_id"].cast(pa.int64()), batch["path"], pa.array(own, pa.string()), pa.array(score, pa.float64()), pa.array(count, pa.int64()), pa.array(whole, pa.bool_())],
                                             names=["doc_id", "path", "own_license", "own_score", "n_headers", "license_file"])


def directory_of(path: Column) -> Column:
    """The path up to its last slash; the root is the empty string."""
    return F.when(F.instr(path, "/") > 0, F.regexp_replace(path, "/[^/]*$", "")).otherwise(F.when(path.isNotNull(), ""))


def nearest_licenses(dirs: DataFrame, licensed: DataFrame) -> DataFrame:
    """dir, inherited, from_dir: for each directory the licence of its nearest ancestor (or itself) that has one.

    Only different directories are expanded to their ancestors and joined, not files.
    """
    parts = F.split("dir", "/")
    up = dirs.select("dir", F.explode(F.when(F.col("dir") == "", F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.size(parts)))).alias("depth"))
    up = up.select("dir", "depth", F.array_join(F.slice(F.split("dir", "/"), F.lit(1), F.col("depth")), "/").alias("from_dir"))
    found = up.join(licensed, "from_dir")
    return found.groupBy("dir").agg(F.max_by(F.struct("license", "from_dir"), "depth").alias("hit")).select("dir", F.col("hit.license").alias("inherited"), F.col("hit.from_dir").alias("from_dir"))


def scan(files: DataFrame) -> DataFrame:
    """files (doc_id, path, text): own and inherited licences of every file.

    Returns doc_id, path, own_license, own_score, n_headers, license_file, license, origin (own, inherited, none), from_dir.
    """
    own = cut(tk.in_small_batches(files.select("doc_id", "path", "text")).mapInArrow(_scanned, OWN), "license-own").withColumn("dir", directory_of(F.col("path")))
    whole = own.where("license_file and dir is not null").groupBy("dir").agg(F.min(F.struct((-F.col("own_score")).alias("s"), F.col("own_license").alias("license"))).alias("best"))
    licensed = whole.select(F.col("dir").alias("from_dir"), "best.license")
    near = nearest_licenses(own.where("dir is not null").select("dir").distinct(), licensed)
    rows = own.join(near, "dir", "left")
    origin = F.when(F.col("own_license").isNotNull(), "own").when(F.col("inherited").isNotNull(), "inherited").otherwise("none")
    return rows.select("doc_id", "path", "own_license", "own_score", "n_headers", "license_file", F.coalesce("own_license", "inherited").alias("license"), origin.alias("origin"),
                       F.when(origin == "inherited", F.col("from_dir")).alias("from_dir"))
