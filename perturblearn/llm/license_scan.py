"""License scans: MinHash bands over overlapping windows retrieve templates, exact containment of shingles verifies.

For each template length, a text is cut into windows a quarter longer than the template, each a quarter further on,
so any stretch as long as the template lies in one window. A window and a template that share at least 0.8 of the
template's shingles have a resemblance of at least `FLOOR`; with `BANDS` bands of `ROWS` hashes such a window meets
its template in some band with probability 1 - (1 - FLOOR^ROWS)^BANDS, above 0.999. A window without a single
template shingle cannot pass verification and is not hashed.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.llm.common import buffers, lower_ascii, mixed, run_codes, sliced

SHINGLE = 5
CONTAINS = 0.8
BANDS, ROWS = 32, 2
FLOOR = 0.45
TABLE_BITS = 20

# Public notices and license texts to look for, by identifier.
TEMPLATES = {
    "gpl-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "cc-by-nc-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "mit-notice": "Released under the MIT License.",
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "bsd-2-clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "gpl-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "mpl-2.0-header": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
}

_WORD = np.zeros(256, bool)
_WORD[0x30:0x3A] = _WORD[0x61:0x7B] = _WORD[0x80:] = True


def words_of(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    low = lower_ascii(raw)
    return run_codes(low, _WORD[low], at)


def shingles(codes: np.ndarray, width: int = SHINGLE) -> np.ndarray:
    """Codes of runs of `width` words, by first word; of all words if there are fewer."""
    if not len(codes):
        return codes
    width = min(width, len(codes))
    out = codes[: len(codes) - width + 1].copy()
    for k in range(1, width):
        out = mixed(out * np.uint64(31) + codes[k : len(codes) - width + 1 + k])
    return out


def signature(hashes: np.ndarray) -> np.ndarray:
    """A band code for each band of the least hashes under BANDS x ROWS permutations."""
    seeds = mixed(np.arange(1, BANDS * ROWS + 1) * 7919)
    least = mixed(hashes[None, :] ^ seeds[:, None]).min(1).reshape(BANDS, ROWS)
    out = np.arange(BANDS, dtype=np.uint64)
    for k in range(ROWS):
        out = mixed(out * np.uint64(1000003) + least[:, k])
    return out


class Templates:
    """Templates by length, their shingles and the bands that retrieve them."""

    def __init__(self, texts: tuple[tuple[str, str], ...]) -> None:
        self.ids = [i for i, _ in texts]
        self.sets: list[np.ndarray] = []
        self.sizes: list[int] = []
        self.lengths: dict[int, list[int]] = {}
        self.bands: dict[int, dict[int, list[int]]] = {}
        self.table = np.zeros(1 << TABLE_BITS, bool)
        for k, (_, text) in enumerate(texts):
            codes, _ = words_of(*buffers(pa.array([text])))
            if len(codes) < SHINGLE:
                raise ValueError(f"template {self.ids[k]} has fewer than {SHINGLE} words")
            own = np.unique(shingles(codes))
            self.sets.append(own)
            self.sizes.append(len(codes))
            self.table[(own >> np.uint64(64 - TABLE_BITS)).astype(np.int64)] = True
            self.lengths.setdefault(len(codes), []).append(k)
            for band in signature(own).tolist():
                self.bands.setdefault(len(codes), {}).setdefault(band, []).append(k)
        self.by_length = {n: np.unique(np.concatenate([self.sets[k] for k in ks])) for n, ks in self.lengths.items()}

    def find(self, codes: np.ndarray) -> list[tuple[int, int, int, float]]:
        """(template, first word, end, containment) of verified windows of one text, the best window of each stretch."""
        hashed = shingles(codes)
        if len(codes) < SHINGLE:
            return []
        maybe = np.flatnonzero(self.table[(hashed >> np.uint64(64 - TABLE_BITS)).astype(np.int64)])
        found: list[tuple[int, int, int, float]] = []
        for length, known in self.by_length.items():
            near = maybe[np.isin(hashed[maybe], known)]
            if not len(near):
                continue
            step = max(1, length // 4)
            width = length + step - SHINGLE + 1  # in shingles
            last = max(0, -(-(len(hashed) - width) // step))
            low = np.maximum(0, -(-(near - width + 1) // step))
            high = np.minimum(near // step, last)
            windows = np.unique(np.concatenate([np.arange(a, b + 1) for a, b in zip(low.tolist(), high.tolist(), strict=True)] or [np.zeros(0, np.int64)]))
            for w in windows.tolist():
                own = np.unique(hashed[w * step : w * step + width])
                candidates = {k for band in signature(own).tolist() for k in self.bands[length].get(band, ())}
                for k in candidates:
                    share = float(np.isin(self.sets[k], own, assume_unique=True).mean())
                    if share >= CONTAINS:
                        found.append((k, w * step, min(len(codes), w * step + length + step), share))
        return self._stretches(hashed, found, len(codes))

    def _stretches(self, hashed: np.ndarray, found: list[tuple[int, int, int, float]], words: int) -> list[tuple[int, int, int, float]]:
        """Verified windows as occurrences: the words that a template's shingles span within each, so that neighbours
        are told apart; of occurrences that overlap the one that holds most stands."""
        exact: dict[tuple[int, int, int], float] = {}
        for k, a, b, _ in found:
            inside = hashed[a : max(a, b - SHINGLE + 1)]
            hits = np.flatnonzero(np.isin(inside, self.sets[k])) + a
            for cut in np.split(hits, np.flatnonzero(np.diff(hits) > self.sizes[k]) + 1):
                # Each occurrence begins at a template's shingle and is as long as the template, about.
                at = 0
                while at < len(cut):
                    near = cut[(cut >= cut[at]) & (cut < cut[at] + self.sizes[k] - SHINGLE + 1 + self.sizes[k] // 4)]
                    firsts = np.flatnonzero(hashed[near] == hashed[near[0]])
                    near = near[: firsts[1]] if len(firsts) > 1 else near
                    share = float(np.isin(self.sets[k], np.unique(hashed[near]), assume_unique=True).mean())
                    if share >= CONTAINS:
                        exact[k, int(near[0]), min(words, int(near[-1]) + SHINGLE)] = share
                        at += len(near)
                    else:
                        at += 1
        best: list[tuple[int, int, int, float]] = []
        for (k, a, b), share in sorted(exact.items(), key=lambda x: (x[0][0], x[0][1], -x[1])):
            if best and best[-1][0] == k and a < best[-1][2]:
                if share > best[-1][3]:
                    best[-1] = (k, a, b, share)
            else:
                best.append((k, a, b, share))
        return best


@lru_cache(maxsize=2)
def compiled(texts: tuple[tuple[str, str], ...]) -> Templates:
    return Templates(texts)


def scan(docs: DataFrame, templates: dict[str, str] | None = None, text: str = "text") -> DataFrame:
    """All columns of `docs` with licenses: an array of (license, first_word, end_word, containment), by license and place.

    A stretch counts if one window holds at least 0.8 of a template's five-word shingles; first_word and end_word are
    where the template's own shingles begin and end in it, so notices back to back are told apart. Words are runs of letters, digits and non-ASCII characters, A-Z lower-cased. Null, empty and shorter
    texts have none; templates need five words. Texts of any length are scanned whole; equal rows get equal results. A
    column called licenses is replaced. Templates are a stated, small list that goes with the code of the tasks.
    """
    texts = tuple(sorted((templates or TEMPLATES).items()))
    kept = docs.drop("licenses")
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema), "licenses array<struct<license:string,first_word:bigint,end_word:bigint,containment:double>>"])
    kind = pa.list_(pa.struct([("license", pa.string()), ("first_word", pa.int64()), ("end_word", pa.int64()), ("containment", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sought = compiled(texts)
        for part, raw, at in sliced(batches, text):
            codes, first = words_of(raw, at)
            hashed = shingles(codes)
            near = np.concatenate([[0], np.cumsum(sought.table[(hashed >> np.uint64(64 - TABLE_BITS)).astype(np.int64)])])
            any_ = near[np.minimum(first[1:], len(hashed))] > near[np.minimum(first[:-1], len(hashed))]
            rows: list[list[dict]] = [[] for _ in range(part.num_rows)]
            for k in np.flatnonzero(any_).tolist():
                rows[k] = [{"license": sought.ids[i], "first_word": a, "end_word": b, "containment": share} for i, a, b, share in sought.find(codes[first[k] : first[k + 1]])]
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(rows, kind)], names=[*part.schema.names, "licenses"])

    return kept.mapInArrow(run, schema)
