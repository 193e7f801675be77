"""Licence scans: template retrieval by MinHash bands over text windows.

Words are letters and digits with inner dots, hyphens and pluses, lower-cased;
a text is the sequence of its five-word shingles. Templates are grouped by the
power of two L above their number of shingles. For each group a text is seen
through windows of three blocks of L / 2 shingles, at every block: whatever is
as long as a template lies whole in one of them. A template of which a window
holds at least 80 % has Jaccard similarity 0.25 or more with that window, so
with ``BANDS`` bands of one coordinate they agree in some band with probability
1 - 0.75**48 > 1 - 1.1e-6. Each template that a window retrieves is verified on
whole shingles: the share of its distinct shingles in the window.

Signatures are by circulant MinHash, and are made of those windows only that
hold a shingle of some template; a band can't agree in any other one. So a text
costs one look-up for each shingle, and memory is that of its shingles.

Defined results: null and empty texts, and those shorter than a shingle, match
nothing; repeated rows give repeated results; a null doc_id stays null; further
columns are not carried; an empty table gives an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, lower_ascii, windows, word_hashes
from .near_dedup import _lists, _permute, _spread

WIDTH, PERCENT, BANDS = 5, 80, 48
WORD = r"[\p{L}\p{N}]+(?:[.+\-][\p{L}\p{N}]+)*"
#: Shingles that are looked up at once.
PART = 1 << 20

#: Notices by which licences are named or granted.
TEMPLATES = {
    "Apache-2.0": [
        "Licensed under the Apache License, Version 2.0",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License.",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    ],
    "MIT": [
        "Released under the MIT License",
        "Licensed under the MIT License",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
    ],
    "GPL-3.0": [
        "This work is licensed under the GNU General Public License, version 3",
        "under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version",
    ],
    "GPL-2.0": [
        "under the terms of the GNU General Public License version 2 as published by the Free Software Foundation",
        "GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version",
    ],
    "LGPL-2.1": ["GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version"],
    "LGPL-3.0": ["under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License"],
    "AGPL-3.0": ["under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License"],
    "BSD-3-Clause": ["Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"],
    "BSD-2-Clause": ["Licensed under the BSD 2-Clause License", "Licensed under the Simplified BSD License"],
    "ISC": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice"],
    "EPL-2.0": ["This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0"],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"],
    "CC-BY-4.0": ["Licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"],
    "CC0-1.0": ["To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work"],
    "Unlicense": ["This is free and unencumbered software released into the public domain"],
}


def shingle_sequence(text: Column) -> Column:
    """Hashes of all five-word shingles in their order."""
    found = F.regexp_extract_all(lower_ascii(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0))
    return let(word_hashes(found), lambda h: windows(h, F.size(h), WIDTH))


def _coordinates(hashes: np.ndarray) -> np.ndarray:
    return _permute(_spread(hashes.view(np.uint64))[:, None] + np.arange(BANDS, dtype=np.uint32))


class Scanner:
    """Templates by group, each with its distinct shingles and its coordinates."""

    def __init__(self, templates: list[np.ndarray], percent: int = PERCENT) -> None:
        self.sets = [np.unique(x) for x in templates]
        if any(len(x) == 0 for x in self.sets):
            raise ValueError(f"a template needs at least {WIDTH} words")
        self.percent = percent
        #: Where a template's shingles stand in it.
        self.order = [{int(h): n for n, h in enumerate(x)} for x in templates]
        self.groups: dict[int, list[int]] = {}
        for k, x in enumerate(templates):
            self.groups.setdefault(max(2, 1 << (len(x) - 1).bit_length()), []).append(k)
        self.width = {k: 3 * (size // 2) for size, members in self.groups.items() for k in members}
        self.keys = {}
        for size, members in self.groups.items():
            least = np.stack([_coordinates(self.sets[k]).min(axis=0) for k in members])
            order = np.argsort(least, axis=0, kind="stable")
            self.keys[size] = (np.take_along_axis(least, order, 0), np.asarray(members)[order])
        self.rings = np.unique(_spread(np.concatenate(self.sets).view(np.uint64)))
        self.seen = np.zeros(1 << 16, bool)
        self.seen[self.rings >> np.uint32(16)] = True

    def scan(self, values: np.ndarray, offsets: np.ndarray) -> list[dict[int, list[tuple[int, int, int]]]]:
        """For each text and template found: its places in order, each as distinct shingles, first and last one.

        A window agrees with a template in a band only if its least value there
        is that of a shingle of the template. So windows without any template's
        shingle can't agree in any band, and signatures are made of the others
        only; that changes nothing of what the bands retrieve.
        """
        found: list[dict[int, dict[int, int]]] = [{} for _ in range(len(offsets) - 1)]
        hits = self._hits(values[offsets[0] : offsets[-1]]) + offsets[0]
        texts = np.searchsorted(offsets, hits, "right") - 1
        for size, (least, owners) in self.keys.items():
            block = size // 2
            first = (hits - offsets[texts]) // block
            begins = np.concatenate([np.stack([texts, first - k]) for k in range(3)], axis=1)
            for text, at in np.unique(begins[:, begins[1] >= 0], axis=1).T.tolist():
                low = int(offsets[text]) + at * block
                window = values[low : min(low + 3 * block, int(offsets[text + 1]))]
                signature = _coordinates(window).min(axis=0)
                for k in np.unique(owners[least == signature]).tolist():
                    self._verify(window, at * block, k, found[text])
        return [{k: self._places(k, hits) for k, hits in sorted(of.items())} for of in found]

    def _hits(self, values: np.ndarray) -> np.ndarray:
        """Places of shingles whose ring value some template has, looked up by a bitmap first."""
        out = []
        for at in range(0, len(values), PART):
            ring = _spread(values[at : at + PART].view(np.uint64))
            maybe = np.flatnonzero(self.seen[ring >> np.uint32(16)])
            out.append(at + maybe[np.isin(ring[maybe], self.rings)])
        return np.concatenate(out) if out else np.array([], np.int64)

    def _verify(self, window: np.ndarray, at: int, k: int, found: dict[int, dict[int, int]]) -> None:
        """Keep the matching shingles of a window that holds enough of a template, by place."""
        hits = np.flatnonzero(np.isin(window, self.sets[k]))
        if 100 * len(np.unique(window[hits])) >= self.percent * len(self.sets[k]):
            found.setdefault(k, {}).update(zip((at + hits).tolist(), window[hits].tolist(), strict=True))

    def _places(self, k: int, hits: dict[int, int]) -> list[tuple[int, int, int]]:
        """Disjoint matches from left to right: the shortest that ends first, and what goes on in the template's order."""
        size, order = len(self.sets[k]), self.order[k]
        need = -(-self.percent * size // 100)
        width = self.width[k]
        at = sorted(hits)
        names = [hits[x] for x in at]
        out: list[tuple[int, int, int]] = []
        held: dict[int, int] = {}
        low = r = 0
        while r < len(at):
            held[names[r]] = held.get(names[r], 0) + 1
            while at[r] - at[low] >= width or len(held) >= need and held[names[low]] > 1:
                held[names[low]] -= 1
                if not held[names[low]]:
                    del held[names[low]]
                low += 1
            if len(held) >= need:
                while r + 1 < len(at) and names[r + 1] not in held and order[names[r + 1]] > order[names[r]] and at[r + 1] - at[low] < width:
                    r += 1
                    held[names[r]] = 1
                out.append((len(held), at[low], at[r]))
                held, low = {}, r + 1
            r += 1
        return out


def scan_licenses(docs: DataFrame, templates: dict[str, list[str]] = TEMPLATES, percent: int = PERCENT) -> DataFrame:
    """doc_id, license, template, n_template, n_found, first_word, last_word: a row for each match.

    Words are counted from 0; the span is that of the match's shingles. Matches of one template don't overlap.
    """
    spark = docs.sparkSession
    names = [(name, text) for name, texts in templates.items() for text in texts]
    rows = spark.createDataFrame([(k, text) for k, (_, text) in enumerate(names)], "k int, text string")
    hashed = {r["k"]: np.array(r["s"], np.int64) for r in rows.select("k", shingle_sequence(F.col("text")).alias("s")).collect()}
    scanner = Scanner([hashed[k] for k in range(len(names))], percent)
    fields = {"doc_id": pa.int64(), "k": pa.int32(), "n_found": pa.int32(), "first_word": pa.int64(), "last_word": pa.int64()}

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values, offsets = _lists(batch.column(1))
            every = zip(batch.column(0).to_pylist(), scanner.scan(values, offsets), strict=True)
            rows = [(doc_id, k, n, a, b + WIDTH - 1) for doc_id, found in every for k, places in sorted(found.items()) for n, a, b in places]
            columns = zip(*rows, strict=True) if rows else [[]] * len(fields)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, fields.values(), strict=True)], names=list(fields))

    sequences = docs.select(F.col("doc_id").cast("bigint"), shingle_sequence(F.col("text")).alias("s"))
    found = sequences.mapInArrow(scan, "doc_id bigint, k int, n_found int, first_word bigint, last_word bigint")
    known = spark.createDataFrame([(k, name, text, len(scanner.sets[k])) for k, (name, text) in enumerate(names)], "k int, license string, template string, n_template int")
    return found.join(F.broadcast(known), "k").select("doc_id", "license", "template", "n_template", "n_found", "first_word", "last_word")
