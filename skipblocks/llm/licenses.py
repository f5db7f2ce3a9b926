"""Licence scan by a positional rare-token index.

Licence notices are templates of words. The index holds the rarest words of each template with their postings (template,
position). In a file the words that the index knows are looked up rarest first; a posting and the word's place in the
file give an alignment, the place where the template would begin. Postings are intersected by it: an alignment gains a
word's weight where the word's place fits, give or take a few words, and no new alignment is begun once the words left
could not bring it to the weight that is asked for. Alignments that reach it are candidates, and a candidate counts if
the template's mandatory phrases stand at their relative positions. Its score is the share of the template's word weight
found near where it should be.
"""

from __future__ import annotations

import math
import re
from collections import Counter, defaultdict
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

from skipblocks.llm.common import batch, documents, slices

WORDS = re.compile(rb"[0-9a-z\x80-\xff]+")

#: Phrases of the base rule and their labels.
BASE_PHRASES = ((b"mit license", "mit"), (b"apache license", "apache"), (b"general public license", "gpl"))

#: Label, notice, mandatory phrases. Notices are short statements, file headers and whole short licences.
TEMPLATES = (
    ("mit", "released under the mit license", ("mit license",)),
    ("mit", "licensed under the mit license see license file in the project root", ("mit license",)),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions", ("permission is hereby granted", "free of charge")),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software", ("this permission notice", "substantial portions of the software")),
    ("apache", "licensed under the apache license version 2 0", ("apache license",)),
    ("apache", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license", ("apache license", "in compliance with the license")),
    ("apache", "you may obtain a copy of the license at http www apache org licenses license 2 0", ("apache org licenses",)),
    ("gpl", "this work is licensed under the gnu general public license version 3", ("general public license",)),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version", ("general public license",)),
    ("gpl", "you should have received a copy of the gnu general public license along with this program if not see http www gnu org licenses", ("general public license",)),
    ("lgpl", "under the terms of the gnu lesser general public license as published by the free software foundation", ("lesser general public license",)),
    ("lgpl", "gnu lesser general public license", ("lesser general public license",)),
    ("agpl", "under the terms of the gnu affero general public license as published by the free software foundation", ("affero general public license",)),
    ("agpl", "gnu affero general public license", ("affero general public license",)),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer", ("source and binary forms", "with or without modification")),
    ("bsd", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission", ("endorse or promote products",)),
    ("bsd", "licensed under the bsd license", ("bsd license",)),
    ("mpl", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at https mozilla org mpl 2 0", ("mozilla public license",)),
    ("mpl", "mozilla public license version 2 0", ("mozilla public license",)),
    ("epl", "made available under the terms of the eclipse public license 2 0 which is available at https www eclipse org legal epl 2 0", ("eclipse public license",)),
    ("cc-by", "licensed under cc by 4 0", ("cc by",)),
    ("cc-by-nc", "licensed under cc by nc 4 0", ("cc by nc",)),
    ("cc-by-sa", "licensed under cc by sa 4 0", ("cc by sa",)),
    ("cc-by-nd", "licensed under cc by nd 4 0", ("cc by nd",)),
    ("cc-by", "licensed under the creative commons attribution 4 0 international license", ("creative commons attribution",)),
    ("cc-by-nc", "licensed under the creative commons attribution noncommercial 4 0 international license", ("attribution noncommercial",)),
    ("cc-by-sa", "licensed under the creative commons attribution sharealike 4 0 international license", ("attribution sharealike",)),
    ("cc0", "dedicated to the public domain under cc0 1 0 universal", ("cc0",)),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies", ("with or without fee",)),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software", ("in no event will the authors be held liable",)),
    ("zlib", "the origin of this software must not be misrepresented you must not claim that you wrote the original software", ("must not be misrepresented",)),
    ("boost", "distributed under the boost software license version 1 0 see accompanying file license 1 0 txt or copy at http www boost org license 1 0 txt", ("boost software license",)),
    ("unlicense", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means", ("free and unencumbered software",)),
    ("wtfpl", "do what the fuck you want to public license", ("you want to public license",)),
    ("proprietary", "copyright all rights reserved", ("all rights reserved",)),
)
#: A label that a more special one at the same place rules out.
SPECIAL = {"cc-by": ("cc-by-nc", "cc-by-sa", "cc-by-nd"), "gpl": ("lgpl", "agpl")}

#: Words too common in any text to look a licence up by.
COMMON = frozenset(w.encode() for w in "a all and any are as at by copy for form free http in is it of obtain or person source that the this to under use using with without work www you may can permitted published terms".split())

SCHEMA = pa.schema(
    [("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("n_matches", pa.int64())]
)
DDL = "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, n_matches long"


class RareTokenIndex:
    """lookups: rare words a template is found by; slack: words that a place may be off; agree: share of these words'
    weight that an alignment must reach; threshold: share of all its words' weight that a match must have."""

    def __init__(self, templates=TEMPLATES, lookups: int = 4, slack: int = 3, agree: float = 0.5, threshold: float = 0.5):
        self.slack, self.agree, self.threshold = slack, agree, threshold
        self.labels = [t[0] for t in templates]
        self.words = [WORDS.findall(t[1].encode()) for t in templates]
        self.keys = [[self._place(ws, WORDS.findall(k.encode())) for k in t[2]] for ws, t in zip(self.words, templates, strict=True)]
        seen = Counter(w for ws in self.words for w in set(ws))
        self.idf = {w: math.log((1 + len(templates)) / n) for w, n in seen.items()}
        self.postings: dict[bytes, list[tuple[int, int]]] = defaultdict(list)
        self.rare: list[list[bytes]] = []
        for t, ws in enumerate(self.words):
            # A template is found by its rarest words alone; one of each key phrase is among them.
            rare = set(sorted(set(ws) - COMMON, key=self.rank)[:lookups])
            rare |= {min((w for w in phrase if w not in COMMON), key=self.rank) for _, phrase in self.keys[t]}
            self.rare.append(sorted(rare, key=self.rank))
            for p, w in enumerate(ws):
                if w in rare:
                    self.postings[w].append((t, p))
        self.need = [agree * sum(self.idf[w] for w in own) for own in self.rare]
        self.weight = [sum(self.idf[w] for w in ws) for ws in self.words]
        self.known = frozenset(self.postings)

    def rank(self, word: bytes) -> tuple[float, bytes]:
        return -self.idf[word], word

    @staticmethod
    def _place(words: list[bytes], phrase: list[bytes]) -> tuple[int, list[bytes]]:
        at = next(k for k in range(len(words)) if words[k : k + len(phrase)] == phrase)
        return at, phrase

    def _phrase_near(self, words: list[bytes], phrase: list[bytes], at: int) -> int | None:
        n = len(phrase)
        for k in sorted(range(max(0, at - self.slack), at + self.slack + 1), key=lambda k: abs(k - at)):
            if words[k : k + n] == phrase:
                return k
        return None

    def alignments(self, words: list[bytes], present: set[bytes]) -> list[tuple[int, int]]:
        """(template, begin) on which rare words of enough weight agree."""
        spots: dict[bytes, list[int]] = defaultdict(list)
        for k, w in enumerate(words):
            if w in present:
                spots[w].append(k)
        left = [sum(self.idf[w] for w in own if w in spots) for own in self.rare]  # weight that a template's words can still bring
        found: list[dict[int, float]] = [{} for _ in self.rare]
        for w in sorted(spots, key=self.rank):
            weight = self.idf[w]
            for t in {t for t, _ in self.postings[w]}:
                own, gained = found[t], {}
                begins = sorted({k - p for u, p in self.postings[w] if u == t for k in spots[w]})
                for begin in begins:
                    near = [b for b in range(begin - self.slack, begin + self.slack + 1) if b in own]
                    for b in near:
                        gained[b] = own[b] + weight
                    if begin not in own and left[t] >= self.need[t]:
                        # Words looked up before may have agreed a little off this place: it takes their best.
                        gained[begin] = max((own[b] for b in near), default=0.0) + weight
                own.update(gained)
                left[t] -= weight
        return [(t, begin) for t, own in enumerate(found) for begin, weight in own.items() if weight >= self.need[t] - 1e-9]

    def scan(self, words: list[bytes], present: set[bytes]) -> list[tuple[str, int, float]]:
        """(label, place, score) of each verified alignment."""
        best: dict[tuple[str, int], float] = {}
        for t, begin in self.alignments(words, present):
            own = self.words[t]
            found = [self._phrase_near(words, phrase, begin + p) for p, phrase in self.keys[t]]
            if None in found:
                continue
            near = 0.0
            for p, w in enumerate(own):
                if w in words[max(0, begin + p - self.slack) : max(0, begin + p + self.slack + 1)]:
                    near += self.idf[w]
            place = (self.labels[t], found[0])
            best[place] = max(best.get(place, 0.0), near / self.weight[t])
        good = {place: s for place, s in best.items() if s >= self.threshold}
        return [(label, at, s) for (label, at), s in good.items() if not any((other, k) in good for other in SPECIAL.get(label, ()) for k in (at - 1, at))]


@lru_cache(1)
def index() -> RareTokenIndex:
    return RareTokenIndex()


def base_places(words: list[bytes]) -> list[tuple[int, str]]:
    out = []
    phrases = [(p.split(), label) for p, label in BASE_PHRASES]
    for k, w in enumerate(words):
        if w == b"license":
            for phrase, label in phrases:
                begin = k - len(phrase) + 1
                if begin >= 0 and words[begin : k + 1] == phrase:
                    out.append((begin, label))
    return out


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, n_matches (verified alignments).

    A null text is empty: no words, null places, empty label strings, score 0. A null id stays null; repeated rows each
    give a row; an empty table gives none; other columns are not read. score is the best alignment's, and at least
    the base phrase's share of its notice where only the base rule fires.
    """

    def run(batches):
        rare = index()
        for b in slices(batches):
            rows = []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                words = WORDS.findall(text.lower())
                present = rare.known.intersection(words)
                base, found = [], []
                if present:
                    base = base_places(words) if b"license" in present else []
                    found = rare.scan(words, present)
                places = [p for p, _ in base]
                own = {label for _, label in base}
                score = max([s for *_, s in found] + [0.5] * bool(base), default=0.0)
                labels = own | {label for label, *_ in found}
                rows.append((doc_id, len(words), len(base), min(places, default=None), max(places, default=None), ",".join(sorted(own)), ",".join(sorted(labels)), min(1.0, score), len(found)))
            if rows:
                yield batch(SCHEMA, **dict(zip(SCHEMA.names, zip(*rows, strict=True), strict=True)))

    return documents(docs, id_col, text_col).mapInArrow(run, DDL)
