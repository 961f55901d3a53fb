"""Licence scans: matching statistics against a generalised suffix automaton of licence tokens.

Phrases and template paragraphs form one automaton. A text's words are streamed through it; at each word the longest
ending match is known. Phrases end where their state lies on the current state's chain of suffix links. Matches that
can't be extended and are long enough are chained per template, in order on both sides, into covered template spans.

Defined cases: null text is the empty text: no words, no labels, score 0; repeated rows are scanned once each; ties
between chains keep the earlier one; words without any licence meaning only end matches.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The base phrases and their labels.
PHRASES = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))
#: Well-known notice paragraphs of public licences, by label.
TEMPLATES = (
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software"),
    ("apache-2", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl", "this work is licensed under the gnu general public license version 3"),
    ("lgpl", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation"),
    ("mpl", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies"),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-sa", "this work is licensed under a creative commons attribution sharealike 4 0 international license"),
    ("all-rights-reserved", "all rights reserved no part of this publication may be reproduced distributed or transmitted in any form or by any means"),
)
#: A-Z to a-z; other ASCII but letters and digits to a space; all else stays.
_WORD_BYTES = bytes(c + 32 if 65 <= c <= 90 else c if c >= 0x80 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))


def words_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_WORD_BYTES).split()


class LicenceAutomaton:
    """Generalised suffix automaton of several token sequences, with all end places of each state by sequence."""

    def __init__(self, sequences: list[list[bytes]], phrases: int):
        self.sequences = sequences
        self.ids: dict[bytes, int] = {}
        for s in sequences:
            for w in s:
                self.ids.setdefault(w, len(self.ids) + 1)
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        self.ends: list[dict[int, tuple[int, ...]]] = [{}]
        for k, s in enumerate(sequences):
            last = 0
            for at, w in enumerate(s):
                last = self._extend(last, self.ids[w])
                self.ends[last][k] = (*self.ends[last].get(k, ()), at)
        for state in sorted(range(1, len(self.link)), key=lambda v: -self.length[v]):
            for k, places in self.ends[state].items():
                known = self.ends[self.link[state]]
                known[k] = tuple(sorted({*places, *known.get(k, ())}))
        own: dict[int, list[int]] = {}
        for k in range(phrases):
            state = 0
            for w in sequences[k]:
                state = self.next[state][self.ids[w]]
            own.setdefault(state, []).append(k)
        #: of each state: the phrases that end wherever it is reached, and those that need a match as long as they are
        self.accepts: list[tuple[int, ...]] = []
        for state in range(len(self.link)):
            found, v = [], state
            while v > 0:
                found += own.get(v, [])
                v = self.link[v]
            self.accepts.append(tuple(found))

    def _extend(self, last: int, token: int) -> int:
        there = self.next[last].get(token)
        if there is not None:
            if self.length[there] == self.length[last] + 1:
                return there
            return self._split(last, token, there)
        new = self._state(self.length[last] + 1)
        v = last
        while v >= 0 and token not in self.next[v]:
            self.next[v][token] = new
            v = self.link[v]
        if v < 0:
            self.link[new] = 0
        else:
            there = self.next[v][token]
            self.link[new] = there if self.length[there] == self.length[v] + 1 else self._split(v, token, there)
        return new

    def _state(self, length: int) -> int:
        self.next.append({})
        self.link.append(0)
        self.length.append(length)
        self.ends.append({})
        return len(self.link) - 1

    def _split(self, v: int, token: int, there: int) -> int:
        copy = self._state(self.length[v] + 1)
        self.next[copy] = dict(self.next[there])
        self.link[copy] = self.link[there]
        self.link[there] = copy
        while v >= 0 and self.next[v].get(token) == there:
            self.next[v][token] = copy
            v = self.link[v]
        return copy

    def run(self, tokens: list[int]) -> Iterator[tuple[int, int]]:
        """The state and length of the longest match that ends at each token."""
        state = size = 0
        for token in tokens:
            while state and token not in self.next[state]:
                state = self.link[state]
                size = self.length[state]
            if token in self.next[state]:
                state = self.next[state][token]
                size += 1
            else:
                state = size = 0
            yield state, size


class LicenceScanner:
    """Scans whole texts. ``least`` is the shortest match that is chained, ``gap`` the widest hole in a chain."""

    def __init__(self, phrases: tuple[tuple[str, str], ...] = PHRASES, templates: tuple[tuple[str, str], ...] = TEMPLATES, least: int = 5, gap: int = 12, covered: float = 0.6):
        self.labels = [x for _, x in phrases] + [x for x, _ in templates]
        self.automaton = LicenceAutomaton([t.encode().split() for t, _ in phrases] + [t.encode().split() for _, t in templates], len(phrases))
        self.phrases, self.least, self.gap, self.covered = len(phrases), least, gap, covered

    def scan(self, text: str | None) -> dict[str, object]:
        a = self.automaton
        words = words_of(text) if text else []
        n = len(words)
        out: dict[str, object] = {"n_words": n, "n_base": 0, "first_word": None, "last_word": None, "base_labels": "", "labels": "", "score": 0.0, "spans": []}
        if not n:
            return out
        get = a.ids.get
        ids = np.fromiter((get(w, 0) for w in words), np.int32, n)
        known = np.flatnonzero(ids)
        if not len(known):
            return out
        breaks = np.flatnonzero(np.diff(known) > 1) + 1
        starts, stops = np.concatenate([[0], breaks]), np.concatenate([breaks, [len(known)]])
        long = stops - starts >= 3
        places: list[tuple[int, int]] = []
        matches: list[tuple[int, int, int]] = []  # state, length, end word
        for begin, end in zip(starts[long], stops[long], strict=True):
            first = int(known[begin])
            state = size = 0
            for k, (new_state, new_size) in enumerate(a.run(ids[first : first + end - begin].tolist())):
                if size >= self.least and new_size <= size:
                    matches.append((state, size, first + k - 1))
                state, size = new_state, new_size
                places += [(first + k - len(a.sequences[p]) + 1, p) for p in a.accepts[state] if size >= len(a.sequences[p])]
            if size >= self.least:
                matches.append((state, size, first + int(end - begin) - 1))
        spans = self._chains(matches)
        base = {self.labels[p] for _, p in places}
        own = {self.labels[k] for k, share, _, _ in spans if share >= self.covered}
        if places:
            out |= {"first_word": min(places)[0], "last_word": max(places)[0]}
        out |= {"n_base": len(places), "base_labels": ",".join(sorted(base)), "labels": ",".join(sorted(base | own)), "spans": spans}
        out["score"] = 1.0 if places else max((s[1] for s in spans), default=0.0)
        return out

    def _chains(self, matches: list[tuple[int, int, int]]) -> list[tuple[int, float, int, int]]:
        """Per template its best chain: template, share of its words covered, first and last word in the text.

        A match may follow another that ends before it does, at most ``gap`` words before it begins, in the text and in the
        template. Matches come in rising order of their ends and never begin before an earlier one, so those that a match may
        follow are the latest ones, down to the first that ends too early; all of them are tried."""
        by_template: dict[int, list[tuple[int, int, int, int]]] = {}
        for state, size, end in matches:
            for k, places in self.automaton.ends[state].items():
                if k >= self.phrases:
                    by_template.setdefault(k, []).extend((end - size + 1, end, at - size + 1, at) for at in places)
        found = []
        for k, parts in sorted(by_template.items()):
            best: list[tuple[int, int, int, int]] = []  # covered words, first word, last word, template end
            low, top = 0, (0, 0, 0)
            for b, e, tb, te in parts:
                while low < len(best) and b - best[low][2] > self.gap:
                    low += 1
                covered, first = te - tb + 1, b
                for c, f, last, t_last in best[low:]:
                    if last < e and te > t_last and tb - t_last <= self.gap:
                        extra = min(te - t_last, te - tb + 1, e - last)
                        if c + extra > covered:
                            covered, first = c + extra, f
                best.append((covered, first, e, te))
                top = max(top, (covered, -first, -e))
            found.append((k, min(1.0, top[0] / len(self.automaton.sequences[k])), -top[1], -top[2]))
        return found


COLUMNS = ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
_SPAN = "array<struct<label:string,covered:double,first_word:long,last_word:long>>"


def scan_licences(docs: DataFrame, scanner: LicenceScanner | None = None, spans: bool = True) -> DataFrame:
    """doc_id, the COLUMNS, and (if asked) the covered template spans of every row of ``docs``."""
    schema = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double" + (f", spans {_SPAN}" if spans else "")

    @F.pandas_udf(schema)
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        own = scanner or LicenceScanner()
        for texts in batches:
            rows = [own.scan(t if isinstance(t, str) else None) for t in texts]
            out = pd.DataFrame({c: [r[c] for r in rows] for c in COLUMNS})
            for c in ("first_word", "last_word"):
                out[c] = out[c].astype("Int64")
            if spans:
                out["spans"] = [[{"label": own.labels[k], "covered": s, "first_word": f, "last_word": e} for k, s, f, e in r["spans"]] for r in rows]
            yield out

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), run(F.col("text").cast("string")).alias("found")).select("doc_id", "found.*")
