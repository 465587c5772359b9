"""Licence scans: MinHash bands over overlapping windows retrieve templates, exact shingle containment verifies them.

A template of n shingles is sought in windows of three blocks of B shingles, B the smallest power of two with
n <= 2B + 1: wherever it stands, one window holds all of it, and its shingles are a third or more of the
window's (a quarter, if only 80 % of them are there). A band is one MinHash value; at that similarity 48 bands
miss a window with a probability below 1e-6 (for templates of one or two shingles, where B is 2, below 2e-4).
A window that shares a band with a template makes the template a candidate of its text; the share of the
template's shingles among all of the text's decides, on the words themselves. So windows only retrieve: words
inserted into a template do not hide it, as a band agrees wherever the template's smallest shingle is a window's.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship_package

WIDTH, BANDS, LEAST_BLOCK = 5, 48, 2
#: Notices and opening paragraphs of public licences, fixed values.
TEMPLATES = {
    "mit-notice": "Released under the MIT License.",
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "gpl-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "cc-by-nc-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "cc-by-4.0-notice": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-sa-4.0-notice": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "apache-2.0": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "gpl-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
}
_WORD = re.compile(r"[a-z0-9]+(?:\.[0-9]+)*|[^\W_a-z0-9]+")


def words_in(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


def shingles(words: list[str], width: int = WIDTH) -> list[tuple[str, ...]]:
    """Runs of width words; the whole sequence if it is shorter, none of no words."""
    return [tuple(words[i : i + width]) for i in range(max(1, len(words) - width + 1))] if words else []


_MULTIPLIERS = np.random.default_rng(5).integers(1, 1 << 63, BANDS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_STEP = np.uint64(0x9E3779B97F4A7C15)


def hashed_shingles(words: list[str], known: dict[str, int], width: int = WIDTH) -> np.ndarray:
    """64-bit numbers of the shingles, from numbers of words that known collects."""
    n = len(words)
    if not n:
        return np.empty(0, dtype=np.uint64)
    if len(known) > 300_000:
        known.clear()
    own = np.empty(n, dtype=np.uint64)
    for i, w in enumerate(words):
        h = known.get(w)
        if h is None:
            h = known[w] = xxhash.xxh64_intdigest(w.encode("utf-8", "surrogatepass"))
        own[i] = h
    size = min(width, n)
    out = own[: n - size + 1].copy()
    for k in range(1, size):
        out = (out ^ (out >> np.uint64(29))) * _STEP + own[k : n - size + 1 + k]
    return out ^ (out >> np.uint64(31))


def minhashes(h: np.ndarray) -> np.ndarray:
    """A row per shingle, a column per band."""
    x = h[:, None] * _MULTIPLIERS[None, :]
    x >>= np.uint64(16)  # the upper bits are the mixed ones
    return x


class Templates:
    def __init__(self, templates: dict[str, str], width: int = WIDTH) -> None:
        self.width, known = width, {}
        self.sets = {name: frozenset(shingles(words_in(t), width)) for name, t in templates.items()}
        self.hashes = np.unique(np.concatenate([hashed_shingles(words_in(t), known, width) for t in templates.values()] or [np.empty(0, dtype=np.uint64)]))
        by_block: dict[int, dict[tuple[int, int], list[str]]] = defaultdict(lambda: defaultdict(list))
        for name, t in templates.items():
            h = np.unique(hashed_shingles(words_in(t), known, width))
            block = LEAST_BLOCK
            while len(h) > 2 * block + 1:
                block *= 2
            for band, value in enumerate(minhashes(h).min(axis=0).tolist()):
                by_block[block][band, value].append(name)
        self.blocks: dict[int, tuple[np.ndarray, dict[tuple[int, int], list[str]]]] = {}
        for b, keys in sorted(by_block.items()):
            some = np.zeros(1 << 16, dtype=bool)  # tells most values apart at once
            some[[v & 0xFFFF for _, v in keys]] = True
            self.blocks[b] = some, dict(keys)

    def touched(self, h: np.ndarray) -> bool:
        """Whether any of the shingles is one of a template's."""
        if not len(self.hashes):
            return False
        at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        return bool((self.hashes[at] == h).any())

    def candidates(self, hashes: list[np.ndarray]) -> Iterator[tuple[int, str]]:
        """(text, template) where a window of the text shares a band with the template."""
        lengths = np.array([len(h) for h in hashes])
        if not lengths.sum():
            return
        low = minhashes(np.concatenate(hashes))
        offset = np.concatenate([[0], np.cumsum(lengths)])
        starts = np.arange(offset[-1])
        for block in range(1, max(self.blocks).bit_length()):
            # Blocks of twice the length: pairs of neighbours from the start of each text on.
            block = 1 << block
            text = np.searchsorted(offset, starts, side="right") - 1
            heads = np.flatnonzero((starts - offset[text]) % block == 0)
            low, starts, text = np.minimum.reduceat(low, heads, axis=0), starts[heads], text[heads]
            if block not in self.blocks:
                continue
            some, keys = self.blocks[block]
            window = low.copy()
            for k in (1, 2):  # three neighbouring blocks of one text
                near = (text[k:] == text[:-k])[:, None]
                np.minimum(window[:-k], low[k:], out=window[:-k], where=near)
            done = set()
            of = text.tolist()
            for w, band in zip(*np.nonzero(some[window & np.uint64(0xFFFF)]), strict=True):
                for name in keys.get((int(band), int(window[w, band])), ()):
                    if (of[w], name) not in done:
                        done.add((of[w], name))
                        yield of[w], name

    def scan(self, texts: list[str | None], known: dict[str, int], least: float, step: int = 60_000) -> list[dict[str, float]]:
        """Per text the containment of each template found. Texts go through in runs of about step shingles, long ones in overlapping parts."""
        found: list[dict[str, float]] = [{} for _ in texts]
        likely: dict[int, set[str]] = defaultdict(set)
        words = [words_in(t) for t in texts]
        overlap = 3 * max(self.blocks) + self.width
        parts: list[tuple[int, int]] = []
        held = 0

        def flush() -> None:
            hashes = [hashed_shingles(words[i][a : a + step], known, self.width) for i, a in parts]
            some = [k for k, h in enumerate(hashes) if self.touched(h)]
            for k, name in self.candidates([hashes[k] for k in some]):
                likely[parts[some[k]][0]].add(name)
            parts.clear()

        for i, w in enumerate(words):
            for a in range(0, max(1, len(w)), step - overlap):
                if w and (a == 0 or a + overlap < len(w)):
                    parts.append((i, a))
                    held += min(step, len(w) - a)
                    if held >= step:
                        flush()
                        held = 0
        flush()
        for i, names in likely.items():
            own = frozenset(shingles(words[i], self.width))
            for name in names:
                share = len(self.sets[name] & own) / len(self.sets[name])
                if share >= least:
                    found[i][name] = share
        return found


def find_licenses(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", templates: dict[str, str] | None = None, least: float = 0.8) -> DataFrame:
    """A row per row of docs: doc_id, licenses (names in order, comma-joined, empty if none), n_licenses, best_containment.

    Null and empty texts have none; texts of any length are scanned whole, in overlapping parts. Names of equal
    containment are listed all. Repeated rows give repeated rows, an empty table gives none, extra columns are not looked at.
    """
    ship_package(docs.sparkSession)
    texts_of = templates or TEMPLATES

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        index, known = Templates(texts_of), {}
        for f in frames:
            got = index.scan([t if isinstance(t, str) else None for t in f["text"]], known, least)
            yield pd.DataFrame({"doc_id": f["doc_id"].array, "licenses": [",".join(sorted(x)) for x in got], "n_licenses": np.array([len(x) for x in got], dtype=np.int64), "best_containment": [max(x.values(), default=0.0) for x in got]})

    kind = docs.schema[id_col].dataType.simpleString()
    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return plain.mapInPandas(run, f"doc_id {kind}, licenses string, n_licenses long, best_containment double")
