"""Licence scans by a generalised suffix automaton of template tokens.

Words that no template has end a match; every stretch of template words that is long enough streams through the automaton, whose
state after each word gives the longest suffix that is a run of some template (matching statistics). Runs of MATCH words
or more, as long as they grow, are long matches; matches of one template that follow each other in the document
and in the template, with at most GAP words between, chain into a span. A template's cover is the share of its words in its
best span; a span with a cover of LABEL_AT or more gives its label if it holds the label's distinguishing words (MARKS), and the score is the greatest cover. A base phrase gives its label and score 1.

Words: A-Z lower-cased, then runs of anything but ASCII punctuation, space and controls. Null text is empty: no words, no
labels, score 0. Texts are read whole, in memory in proportion to one text. Repeated rows get equal results; other columns aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

MATCH = 5
GAP = 12
LABEL_AT = 0.3

#: Base phrases and their labels.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Opening or granting words of public licences and the usual short notices, by label.
TEMPLATES = [
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software"),
    ("mit", "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement"),
    ("mit", "released under the mit license"),
    ("apache-2", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0"),
    ("apache-2", "licensed under the apache license version 2 0"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies"),
    ("gpl-3", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl-3", "this work is licensed under the gnu general public license version 3"),
    ("gpl-2", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version"),
    ("lgpl-2.1", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version"),
    ("lgpl-3", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("agpl-3", "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl-2", "this work is licensed under the gnu general public license version 2"),
    ("lgpl-2.1", "this work is licensed under the gnu lesser general public license version 2 1"),
    ("lgpl-3", "this work is licensed under the gnu lesser general public license version 3"),
    ("agpl-3", "this work is licensed under the gnu affero general public license version 3"),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("unlicense", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means"),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-sa", "this work is licensed under a creative commons attribution sharealike 4 0 international license"),
    ("cc-by-nc", "this work is licensed under a creative commons attribution noncommercial 4 0 international license"),
    ("cc-by-nd", "this work is licensed under a creative commons attribution noderivatives 4 0 international license"),
    ("cc-by-nc-sa", "this work is licensed under a creative commons attribution noncommercial sharealike 4 0 international license"),
    ("cc-by-nc-nd", "this work is licensed under a creative commons attribution noncommercial noderivatives 4 0 international license"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc0", "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work"),
    ("cc0", "this work is licensed under the creative commons cc0 1 0 universal license"),
    ("arr", "all rights reserved no part of this publication may be reproduced distributed or transmitted in any form or by any means without the prior written permission of the publisher"),
]

_GNU = {"gpl": "gnu general public license", "lgpl": "gnu lesser general public license", "agpl": "gnu affero general public license"}
_AFTER = ("4 0", "3 0", "2 5", "2 0", "1 0", "international", "unported", "license")


def _gnu(family: str, version: str) -> list[tuple[str, ...]]:
    return [(_GNU[family],), tuple(f"{before}{version}" for before in ("either version ", "foundation version ", "license version ", "license v", "license v "))]


def _cc(*kinds: str) -> list[tuple[str, ...]]:
    return [tuple(f"creative commons attribution{k and ' ' + k} {a}" for k in kinds for a in _AFTER)]


#: Labels whose templates share most words with those of others: of each tuple a span, or the SLACK words after it, must hold one phrase.
MARKS = {
    "apache-2": [("apache license version 2", "apache license v2", "apache license 2 0")],
    "mpl-2": [("mozilla public license v 2", "mozilla public license version 2")],
    "gpl-2": _gnu("gpl", "2"), "gpl-3": _gnu("gpl", "3"), "lgpl-2.1": _gnu("lgpl", "2 1"), "lgpl-3": _gnu("lgpl", "3"), "agpl-3": _gnu("agpl", "3"),
    "cc-by": _cc(""), "cc-by-sa": _cc("sharealike", "share alike"), "cc-by-nd": _cc("noderivatives", "noderivs", "no derivatives"),
    "cc-by-nc": [(*_cc("noncommercial", "non commercial")[0], "cc by nc 4 0")], "cc-by-nc-sa": _cc("noncommercial sharealike", "non commercial share alike"),
    "cc-by-nc-nd": _cc("noncommercial noderivatives", "noncommercial noderivs", "non commercial no derivatives"), "cc0": [("waived all copyright and related", "commons cc0")],
}
SLACK = 3

_WORD = bytes.maketrans(bytes(range(128)), bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(128)))


def words(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(_WORD).split()


class Automaton:
    """Suffix automaton of several token sequences; state 0 is the empty word."""

    def __init__(self, sequences: list[list[int]]):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        ends: list[dict[int, int]] = [{}]  # state -> sequence -> end of its first occurrence there
        for number, sequence in enumerate(sequences):
            last = 0
            for i, token in enumerate(sequence):
                last = self._extend(last, token, ends)
                ends[last].setdefault(number, i + 1)
        for s in sorted(range(1, len(self.next)), key=self.length.__getitem__, reverse=True):
            if self.link[s] > 0:
                up = ends[self.link[s]]
                for number, end in ends[s].items():
                    up[number] = min(end, up.get(number, end))
        self.ends = ends

    def _new(self, length: int, ends: list) -> int:
        self.next.append({})
        self.link.append(0)
        self.length.append(length)
        ends.append({})
        return len(self.next) - 1

    def _split(self, p: int, token: int, q: int, ends: list) -> int:
        """A state of its own for the shorter words of q that p leads to."""
        new = self._new(self.length[p] + 1, ends)
        self.next[new], self.link[new] = dict(self.next[q]), self.link[q]
        self.link[q] = new
        while p >= 0 and self.next[p].get(token) == q:
            self.next[p][token] = new
            p = self.link[p]
        return new

    def _extend(self, last: int, token: int, ends: list) -> int:
        q = self.next[last].get(token)
        if q is not None:
            return q if self.length[q] == self.length[last] + 1 else self._split(last, token, q, ends)
        now, p = self._new(self.length[last] + 1, ends), last
        while p >= 0 and token not in self.next[p]:
            self.next[p][token] = now
            p = self.link[p]
        if p >= 0:
            q = self.next[p][token]
            self.link[now] = q if self.length[q] == self.length[p] + 1 else self._split(p, token, q, ends)
        return now

    def statistics(self, tokens: list[int]) -> Iterator[tuple[int, int]]:
        """After each token: the state and length of the longest suffix that some sequence holds."""
        state = length = 0
        for t in tokens:
            while state and t not in self.next[state]:
                state = self.link[state]
                length = self.length[state]
            if t in self.next[state]:
                state, length = self.next[state][t], length + 1
            else:
                state = length = 0
            yield state, length


@cache
def _machine() -> tuple[dict[bytes, int], Automaton, list[int]]:
    split = [t.encode().split() for _, t in TEMPLATES]
    ids = {w: i + 1 for i, w in enumerate(dict.fromkeys(w for t in split for w in t))}
    return ids, Automaton([[ids[w] for w in t] for t in split]), [len(t) for t in split]


def long_matches(tokens: list[int], offset: int) -> list[tuple[int, int, int]]:
    """(start, length, state) of matches of MATCH tokens or more that the next token doesn't lengthen."""
    _, machine, _ = _machine()
    out, before = [], (0, 0)
    for i, now in enumerate([*machine.statistics(tokens), (0, 0)]):
        if before[1] >= MATCH and now[1] != before[1] + 1:
            out.append((offset + i - before[1], before[1], before[0]))
        before = now
    return out


def spans(ws: list[bytes]) -> list[tuple[str, int, int, float]]:
    """(label, first word, end, cover) of each chained span, by template and place."""
    ids, machine, sizes = _machine()
    tokens = list(map(ids.get, ws, [0] * len(ws)))
    inside = np.array(tokens, dtype=np.int32) > 0
    edge = np.flatnonzero(np.diff(np.concatenate(([False], inside, [False])).astype(np.int8)))
    found = [m for s, e in zip(edge[0::2].tolist(), edge[1::2].tolist(), strict=True) if e - s >= MATCH for m in long_matches(tokens[s:e], s)]
    chains: dict[int, list[list[int]]] = {}
    for start, length, state in found:
        for number, end in machine.ends[state].items():
            own = chains.setdefault(number, [])
            if own and 0 <= start - own[-1][1] <= GAP and end - length >= own[-1][2]:
                own[-1][1:] = [start + length, end, own[-1][3] + length]
            elif own and own[-1][0] <= start < own[-1][1] and end > own[-1][2]:  # overlaps the one before: only what is new counts
                own[-1][1:] = [start + length, end, own[-1][3] + min(start + length - own[-1][1], end - own[-1][2])]
            else:
                own.append([start, start + length, end, length])
    return [(TEMPLATES[number][0], s, e, min(1.0, held / sizes[number])) for number, own in sorted(chains.items()) for s, e, _, held in own]


def base_places(ws: list[bytes]) -> list[tuple[int, str]]:
    """(word, label) of each place of a base phrase."""
    flat = b" " + b" ".join(ws) + b" "
    out = []
    for phrase, label in PHRASES.items():
        sought = f" {phrase} ".encode()
        at = flat.find(sought)
        word, seen = 0, 0
        while at >= 0:
            word, seen = word + flat.count(b" ", seen, at), at
            out.append((word, label))
            at = flat.find(sought, at + 1)
    return out


def told_apart(label: str, ws: list[bytes]) -> bool:
    """Whether the words hold the distinguishing phrases of the label."""
    flat = b" " + b" ".join(ws) + b" "
    return all(any(f" {phrase} ".encode() in flat for phrase in phrases) for phrases in MARKS.get(label, ()))


def scanned(text: str | None) -> tuple:
    ws = words(text)
    base = base_places(ws)
    covers: dict[str, float] = {}
    more: set[str] = set()
    for label, s, e, cover in spans(ws):
        covers[label] = max(cover, covers.get(label, 0.0))
        if cover >= LABEL_AT and told_apart(label, ws[s : e + SLACK]):
            more.add(label)
    labels = {label for _, label in base}
    score = 1.0 if base else max(covers.values(), default=0.0)
    more |= labels
    at = [w for w, _ in base]
    return len(ws), len(base), min(at, default=None), max(at, default=None), ",".join(sorted(labels)), ",".join(sorted(more)), score


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, text) -> doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score."""
    names = ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"]
    kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = list(zip(*[scanned(t.as_py()) for t in batch.column("text")], strict=True)) or [()] * 7
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(c, k) for c, k in zip(rows, kinds, strict=True)]], names=names)

    kept = docs.select("doc_id", "text")
    return kept.mapInArrow(run, f"doc_id {dict(kept.dtypes)['doc_id']}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")


def found_spans(docs: DataFrame) -> DataFrame:
    """(doc_id, text) -> one row for each span: doc_id, label, first_word, end_word, cover."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(i, *s) for i, t in enumerate(batch.column("text")) for s in spans(words(t.as_py()))]
            cols = list(zip(*rows, strict=True)) or [()] * 5
            ids = batch.column("doc_id").take(pa.array(cols[0], pa.int64()))
            yield pa.RecordBatch.from_arrays([ids, pa.array(cols[1], pa.string()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int64()), pa.array(cols[4], pa.float64())], names=["doc_id", "label", "first_word", "end_word", "cover"])

    kept = docs.select("doc_id", "text")
    return kept.mapInArrow(run, f"doc_id {dict(kept.dtypes)['doc_id']}, label string, first_word long, end_word long, cover double")


def op8_licences(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    return scan(table(spark, sf_dir, "documents"))
