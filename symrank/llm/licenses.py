"""License scans with a generalised suffix automaton over the words of license notices.

Documents are streamed through the automaton, which gives at every word the longest string of words that ends there
and lies in some notice. Long matches of one notice, in order and close together, are chained into a span; the part of
the notice that a chain covers is its score.
"""

from __future__ import annotations

from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Phrases and their labels.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: Opening or marking sentences of public licenses, and the whole bodies of short ones.
NOTICES = {
    "mit": ["Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software", "Released under the MIT License", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."],
    "apache": ["Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0", "Licensed under the Apache License, Version 2.0"],
    "gpl": ["This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.", "This work is licensed under the GNU General Public License, version 3"],
    "lgpl": ["This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation"],
    "agpl": ["you can redistribute it and/or modify it under the terms of the GNU Affero General Public License"],
    "cc-by": ["This work is licensed under a Creative Commons Attribution 4.0 International License", "Licensed under CC BY 4.0"],
    "cc-by-nc": ["This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License", "Licensed under CC BY-NC 4.0"],
    "cc-by-sa": ["This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License", "Licensed under CC BY-SA 4.0"],
    "cc0": ["To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work"],
    "bsd": ["Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."],
    "isc": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."],
    "zlib": ["This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions"],
    "unlicense": ["This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."],
    "boost": ["Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the \"Software\") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so"],
    "mpl": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"],
}
#: Matches of fewer words start no chain; a chain may skip so many words of a document; it counts from this part of its notice on.
LEAST, GAP, COVER = 3, 12, 0.8

_TABLE = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words(text: str | None) -> list[bytes]:
    """Runs of digits, letters and anything beyond ASCII, A-Z lower-cased."""
    return (text or "").encode("utf-8", "replace").translate(_TABLE).split()


class Automaton:
    """Generalised suffix automaton: state 0 is the root; each state knows where its strings end in the notices."""

    def __init__(self, strings: list[list[int]]):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.size = [-1], [0]
        self.ends: list[list[tuple[int, int]]] = [[]]
        self.lost: dict[tuple[int, int], list[tuple[int, int]]] = {}
        for k, s in enumerate(strings):
            last = 0
            for at, token in enumerate(s):
                last = self.extend(last, token)
                self.ends[last].append((k, at))
        for v in sorted(range(1, len(self.size)), key=lambda v: -self.size[v]):
            up = self.link[v]
            if up:
                self.ends[up] = sorted(set(self.ends[up] + self.ends[v]))

    def state(self, size: int, link: int, to: dict[int, int]) -> int:
        self.next.append(to)
        self.link.append(link)
        self.size.append(size)
        self.ends.append([])
        return len(self.size) - 1

    def split(self, p: int, q: int, token: int) -> int:
        new = self.state(self.size[p] + 1, self.link[q], dict(self.next[q]))
        self.link[q] = new
        while p >= 0 and self.next[p].get(token) == q:
            self.next[p][token] = new
            p = self.link[p]
        return new

    def extend(self, last: int, token: int) -> int:
        q = self.next[last].get(token)
        if q is not None:
            return q if self.size[q] == self.size[last] + 1 else self.split(last, q, token)
        new, p = self.state(self.size[last] + 1, 0, {}), last
        while p >= 0 and token not in self.next[p]:
            self.next[p][token] = new
            p = self.link[p]
        if p >= 0:
            q = self.next[p][token]
            self.link[new] = q if self.size[q] == self.size[p] + 1 else self.split(p, q, token)
        return new

    def left_behind(self, v: int, to: int) -> list[tuple[int, int]]:
        """Where the strings of state v end in notices that don't go on to state `to`."""
        lost = self.lost.get((v, to))
        if lost is None:
            on = set(self.ends[to])
            lost = self.lost[v, to] = [(k, at) for k, at in self.ends[v] if (k, at + 1) not in on]
        return lost

    def walk(self, tokens: list[int]):
        """(state, words of its string that match, state and words after the next word) at every word."""
        v = size = 0
        for t in tokens:
            before = v, size
            to = self.next[v].get(t)
            while to is None and v:
                v = self.link[v]
                size = self.size[v]
                to = self.next[v].get(t)
            v, size = (0, 0) if to is None else (to, size + 1)
            yield *before, v, size

    def matches(self, tokens: list[int], least: int):
        """(last word, words, state) of the longest matches that the next word doesn't lengthen."""
        v = size = 0
        for i, (v0, n0, v, size) in enumerate(self.walk(tokens)):
            if n0 >= least and size != n0 + 1:
                yield i - 1, n0, v0
        if size >= least:
            yield len(tokens) - 1, size, v

    def ended(self, tokens: list[int], least: int):
        """(last word, words, ends in notices) of the same for each notice by itself: a match that goes on in one notice may be
        at its end in another."""
        v = size = 0
        for i, (v0, n0, v, size) in enumerate(self.walk(tokens)):
            if n0 >= least:
                ends = self.ends[v0] if size != n0 + 1 else self.left_behind(v0, v)
                if ends:
                    yield i - 1, n0, ends
        if size >= least:
            yield len(tokens) - 1, size, self.ends[v]


class Scanner:
    def __init__(self, notices: dict[str, list[str]] | None = None):
        notices = NOTICES if notices is None else notices
        texts = [(label, words(t)) for label, ts in notices.items() for t in ts]
        self.index = {w: i for i, w in enumerate(sorted({w for _, ws in texts for w in ws}))}
        self.labels = [label for label, _ in texts]
        self.sizes = [len(ws) for _, ws in texts]
        self.automaton = Automaton([[self.index[w] for w in ws] for _, ws in texts])
        self.phrases = [(b" " + p.encode() + b" ", label) for p, label in PHRASES.items()]

    def base(self, line: bytes) -> tuple[list[int], set[str]]:
        """Starts, in words, of all places of the phrases in words joined and framed by blanks; their labels."""
        starts, labels = [], set()
        for phrase, label in self.phrases:
            at, seen, done = line.find(phrase), 0, 0
            while at >= 0:
                seen += line.count(b" ", done, at)
                done = at
                starts.append(seen)
                labels.add(label)
                at = line.find(phrase, at + 1)
        return starts, labels

    def chains(self, ids: np.ndarray) -> list[tuple[int, int, int, float]]:
        """(notice, first word, last word, covered part) of chains of matches: all that cover COVER of a notice, else the best of it."""
        if len(ids) < LEAST:
            return []
        inside = np.concatenate([[0], (ids >= 0).astype(np.int8), [0]])
        edge = np.flatnonzero(np.diff(inside))
        best: dict[int, list[tuple[int, int, int, float]]] = {}
        live: dict[int, tuple[int, int, int, int]] = {}  # notice: first and last word, end in the notice, covered words

        def close(k: int) -> None:
            first, last, _, covered = live.pop(k)
            part = covered / self.sizes[k]
            held = best.setdefault(k, [])
            if held and held[0][3] < COVER and part > held[0][3]:
                held.clear()
            if not held or part >= COVER:
                held.append((k, first, last, part))

        for a, b in zip(edge[::2].tolist(), edge[1::2].tolist()):
            if b - a < LEAST:
                continue
            for end, size, ended in self.automaton.ended(ids[a:b].tolist(), LEAST):
                first, last = a + end - size + 1, a + end
                for k, stop in ended:
                    if k in live:
                        _, before, reached, covered = live[k]
                        # an overlap counts once; what goes back in the notice starts a new chain
                        fresh = min(size, last - before, stop - reached)
                        if first - before <= GAP and stop > reached and stop - size + 1 + (size - fresh) > reached and fresh > 0:
                            live[k] = (live[k][0], last, stop, covered + fresh)
                            continue
                        if size < covered and first - before <= GAP:
                            continue
                        close(k)
                    live[k] = (first, last, stop, size)
        for k in list(live):
            close(k)
        return [c for k in sorted(best) for c in best[k]]

    def scan(self, text: str | None) -> dict:
        ws = words(text)
        starts, base = self.base(b" " + b" ".join(ws) + b" ")
        ids = np.fromiter(map(self.index.get, ws, repeat(-1)), np.int64, len(ws))
        found = [(self.labels[k], a, b, part) for k, a, b, part in self.chains(ids)]
        spans = [s for s in found if s[3] >= COVER]
        score = max([0.0, *(s[3] for s in found), *([1.0] if starts else [])])
        return {
            "n_words": len(ws),
            "n_base": len(starts),
            "first_word": min(starts, default=None),
            "last_word": max(starts, default=None),
            "base_labels": ",".join(sorted(base)),
            "labels": ",".join(sorted(base | {s[0] for s in spans})),
            "score": score,
            "spans": [{"label": s[0], "first": s[1], "last": s[2], "covered": s[3]} for s in spans],
        }


_COLUMNS = [("n_words", "long", pa.int64()), ("n_base", "long", pa.int64()), ("first_word", "long", pa.int64()), ("last_word", "long", pa.int64()), ("base_labels", "string", pa.string()), ("labels", "string", pa.string()), ("score", "double", pa.float64())]
_SPAN = pa.list_(pa.struct([("label", pa.string()), ("first", pa.int64()), ("last", pa.int64()), ("covered", pa.float64())]))
_scanners: dict[str, Scanner] = {}


def scan_licenses(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", notices: dict[str, list[str]] | None = None) -> DataFrame:
    """Per document: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans.

    Base columns tell where the fixed phrases stand, by words from 0; labels has those of chains over COVER of a notice
    too, and spans these chains. score is the largest part of a notice that a chain covers, 1 with a phrase. Null is an
    empty text: no words, no labels, score 0. Repeated rows give repeated rows; extra columns are ignored.
    """
    key = repr(notices)

    def run(batches):
        scanner = _scanners.get(key) or _scanners.setdefault(key, Scanner(notices))
        for b in batches:
            texts = b.column(1).to_pylist()
            for at in range(0, len(texts), 1000):
                rows = [scanner.scan(t) for t in texts[at : at + 1000]]
                cols = [pa.array([r[n] for r in rows], t) for n, _, t in _COLUMNS] + [pa.array([r["spans"] for r in rows], _SPAN)]
                yield pa.record_batch([b.column(0).slice(at, 1000), *cols], ["id", *(n for n, _, _ in _COLUMNS), "spans"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    out = ", ".join(f"{n} {t}" for n, t, _ in _COLUMNS)
    return rows.mapInArrow(run, f"id long, {out}, spans array<struct<label: string, first: long, last: long, covered: double>>").withColumnRenamed("id", id_col)
