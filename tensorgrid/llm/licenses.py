"""Licence scans: word-bigram Dice coefficient of text windows against templates.

Text and templates are normalised alike (ASCII letters folded, everything but
letters, digits and non-ASCII characters parts words).  A template is compared
with all windows of its own length; the number of window bigrams that the
template knows bounds the coefficient from above, so only windows whose bound
reaches the threshold are compared exactly, on multisets of bigrams.  A document
too short for a template by the size bound never meets it.

Defined cases: null and empty texts hold no licence; of equal coefficients the
first template by name wins, then the earliest window; repeated rows are scanned
each; an empty table gives an empty result; only two columns are read.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textvec import LOWER, Words, mix, raw, row_slices

#: Public licence texts and notices.
TEMPLATES = {
    "Apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "CC-BY-4.0-notice": "Licensed under CC BY 4.0.",
    "CC-BY-NC-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "CC-BY-SA-4.0-notice": "Licensed under CC BY-SA 4.0.",
    "GPL-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "GPL-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "MIT-notice": "Released under the MIT License.",
    "Unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
}
_NORMAL = LOWER.copy()
_NORMAL[[b for b in range(128) if not chr(b).isalnum()]] = 32
_BASE = 0x9E6C63D0876A9A47


def _normal(texts: pa.Array) -> Words:
    body, offsets = raw(texts)
    body = np.ascontiguousarray(_NORMAL[body])
    return Words(pa.LargeStringArray.from_buffers(len(offsets) - 1, pa.py_buffer(np.ascontiguousarray(offsets)), pa.py_buffer(body)))


def _bigrams(h: np.ndarray) -> np.ndarray:
    return mix(h[:-1] * np.uint64(_BASE) + h[1:])


class Templates:
    """Bigram multisets of the templates, and their union for one look-up a bigram."""

    def __init__(self, texts: dict[str, str]):
        self.names = sorted(texts)
        self.bags = [Counter(_bigrams(_normal(pa.array([texts[k]])).hashes).tolist()) for k in self.names]
        self.sizes = [sum(b.values()) for b in self.bags]
        if min(self.sizes, default=1) < 1:
            raise ValueError("a template needs at least two words")
        self.union = np.unique(np.array([g for b in self.bags for g in b], dtype=np.uint64))
        self.member = np.zeros((len(self.names), len(self.union) + 1), dtype=bool)
        for k, b in enumerate(self.bags):
            self.member[k, np.searchsorted(self.union, np.array(list(b), dtype=np.uint64))] = True

    def look_up(self, grams: np.ndarray) -> np.ndarray:
        """Place in the union, its length where unknown."""
        at = np.searchsorted(self.union, grams)
        known = self.union[np.minimum(at, len(self.union) - 1)] == grams if len(self.union) else np.zeros(len(grams), bool)
        return np.where(known, at, len(self.union))


def dice(a: Counter, b: Counter) -> float:
    both = sum(min(n, b[g]) for g, n in a.items() if g in b)
    total = sum(a.values()) + sum(b.values())
    return 2 * both / total if total else 0.0


def _matches(grams: np.ndarray, at: np.ndarray, rules: Templates, least: float) -> list[tuple[float, int, int, int]]:
    """(coefficient, template, first word, words) of the disjoint best windows of one text."""
    n, found = len(grams), []
    if not n or (at == len(rules.union)).all():
        return found
    for k, size in enumerate(rules.sizes):
        if 2 * n < least * (n + size):  # even a window that is all template falls short
            continue
        w = min(n, size)
        hits = np.concatenate(([0], np.cumsum(rules.member[k, at])))
        inside = hits[w:] - hits[:-w]
        places = np.flatnonzero(2 * inside >= least * (w + size))
        for p in places.tolist():
            d = dice(Counter(grams[p : p + w].tolist()), rules.bags[k])
            if d >= least:
                found.append((d, k, p, w + 1))
    found.sort(key=lambda m: (-m[0], m[1], m[2]))
    kept: list[tuple[float, int, int, int]] = []
    taken = np.zeros(n + 1, dtype=bool)
    for m in found:
        if not taken[m[2] : m[2] + m[3]].any():
            kept.append(m)
            taken[m[2] : m[2] + m[3]] = True
    return kept


def _scan_rows(texts: dict[str, str], least: float):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rules = Templates(texts)
        for batch in batches:
            best, coefficient, number, spans = [], [], [], []
            for _, column in row_slices(batch.column(1)):
                words = _normal(column)
                grams = _bigrams(words.hashes) if len(words.hashes) > 1 else np.zeros(0, np.uint64)
                at = rules.look_up(grams)
                for lo, hi in zip(words.first[:-1].tolist(), words.first[1:].tolist(), strict=True):
                    found = _matches(grams[lo : hi - 1], at[lo : hi - 1], rules, least) if hi - lo > 1 else []
                    best.append(rules.names[found[0][1]] if found else None)
                    coefficient.append(found[0][0] if found else 0.0)
                    number.append(len(found))
                    spans.append(",".join(f"{rules.names[k]}:{p}:{p + w}" for _, k, p, w in sorted(found, key=lambda m: m[2])))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(best, pa.string()), pa.array(coefficient, pa.float64()), pa.array(number, pa.int64()), pa.array(spans, pa.string())], names=["doc_id", "license", "dice", "n_licenses", "spans"])

    return scan


def scan(docs: DataFrame, templates: dict[str, str] | None = None, least: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, best licence (null if none), its coefficient, number of disjoint matches, and their spans (name:first word:word after)."""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_scan_rows(templates or TEMPLATES, least), "doc_id long, license string, dice double, n_licenses long, spans string")
