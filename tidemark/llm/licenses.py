"""License scans with a positional index of rare words.

Templates of licence notices are cut into words and indexed: word -> (template, position). Each template is
looked up by its rarest places, rare by the document counts of their words over the whole corpus, and by so many of them that
a start with the least share of aligned words has LEAST_VOTES among them: no start is missed, whatever else
the file holds. Each such word in a file votes, through the posting, for the place where the template would start. Starts
with enough votes are verified: the aligned words are compared and the template's key phrases must all stand
near; a template with a key word that the file lacks does not vote. Beside that, fixed phrases give base labels.

Defined results: a null text counts as empty: no words, no labels, score 0, null places. Repeated
rows give repeated rows. An empty table gives no rows. Texts of any length are scanned whole. Other columns pass through, one named like the output is replaced.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.llm.common import documents, in_workers, schema_with, slices, texts_of, with_column

#: Base phrases and their labels (fixed values of the contract).
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

#: Notices by label, with the phrases that must stand at or near an aligned place.
TEMPLATES = [
    ("mit", "released under the MIT License", ["mit license"]),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", ["permission is hereby granted"]),
    ("apache", "licensed under the Apache License version 2 0", ["apache license"]),
    ("apache", "you may not use this file except in compliance with the license you may obtain a copy of the license at", ["in compliance with the license"]),
    ("gpl", "this work is licensed under the GNU General Public License version 3", ["general public license"]),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license", ["general public license"]),
    ("lgpl", "licensed under the GNU Lesser General Public License", ["lesser general public license"]),
    ("cc-by-nc", "licensed under CC BY NC 4 0", ["cc by nc"]),
    ("cc-by-nc", "creative commons attribution noncommercial 4 0 international license", ["creative commons attribution noncommercial"]),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", ["redistribution and use in source and binary forms"]),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", ["with or without fee"]),
    ("mpl", "this source code form is subject to the terms of the mozilla public license v 2 0", ["mozilla public license"]),
    ("agpl", "licensed under the GNU Affero General Public License", ["affero general public license"]),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license", ["creative commons attribution 4 0"]),
    ("cc-by-sa", "creative commons attribution sharealike 4 0 international license", ["creative commons attribution sharealike"]),
    ("cc0", "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work", ["waived all copyright"]),
    ("unlicense", "this is free and unencumbered software released into the public domain", ["free and unencumbered software"]),
    ("boost", "distributed under the boost software license version 1 0", ["boost software license"]),
    ("epl", "this program and the accompanying materials are made available under the terms of the eclipse public license", ["eclipse public license"]),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software", ["in no event will the authors be held liable"]),
]

LEAST_VOTES, LEAST_SHARE, NEAR = 2, 0.6, 3

_TABLE = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words(text: str) -> list[bytes]:
    """Runs of ASCII letters and digits and of anything beyond ASCII, A-Z in lower case."""
    return text.encode("utf-8", "surrogatepass").translate(_TABLE).split()


def _places(of: list[bytes], phrase: list[bytes]) -> list[int]:
    """All places where the phrase's words stand consecutively."""
    last, found, at = phrase[-1], [], len(phrase) - 1
    while True:
        try:
            at = of.index(last, at)
        except ValueError:
            return found
        if of[at - len(phrase) + 1 : at + 1] == phrase:
            found.append(at - len(phrase) + 1)
        at += 1


class Index:
    def __init__(self, templates=TEMPLATES, phrases=PHRASES):
        self.templates = [(label, words(text), [words(k) for k in keys]) for label, text, keys in templates]
        self.phrases = [(words(p), label) for p, label in phrases.items()]
        self.postings: dict[bytes, list[tuple[int, int]]] = defaultdict(list)
        for t, (_, ws, _) in enumerate(self.templates):
            for i, w in enumerate(ws):
                self.postings[w].append((t, i))
        self.key_words = [frozenset(w for k in keys for w in k) for _, _, keys in self.templates]
        self._last: tuple[dict[bytes, float], list[list[int]]] | None = None
        self.vocabulary = frozenset(self.postings).union({w for p, _ in self.phrases for w in p}, *self.key_words)

    def base(self, of: list[bytes], present: frozenset) -> list[tuple[int, str]]:
        return sorted((i, label) for p, label in self.phrases if present.issuperset(p) for i in _places(of, p))

    def voting(self, rarity: dict[bytes, float]) -> list[list[int]]:
        """The voting places of each template, its rarest; kept for the last rarity given.

        A start with the least share misses L - least of the template's L places, so that of any L - least + LEAST_VOTES places it has LEAST_VOTES.
        """
        if self._last is None or self._last[0] is not rarity:
            chosen = []
            for _, ws, _ in self.templates:
                least = next((n for n in range(1, len(ws) + 1) if n / len(ws) >= LEAST_SHARE), 0)
                chosen.append(sorted(range(len(ws)), key=lambda q: (-rarity.get(ws[q], 0.0), q))[: len(ws) - least + LEAST_VOTES])  # noqa: B023
            self._last = rarity, chosen
        return self._last[1]

    def matches(self, of: list[bytes], present: frozenset, rarity: dict[bytes, float]) -> list[tuple[str, int, float]]:
        """(label, place, share of the template's words that stand where they should) of verified templates."""
        rare = self.voting(rarity)
        chosen = defaultdict(list)
        for t, (_, ws, _) in enumerate(self.templates):
            if present.issuperset(self.key_words[t]):
                for q in rare[t]:
                    chosen[ws[q]].append((t, q))
        if not chosen:
            return []
        votes = Counter()
        for i, w in enumerate(of):
            if w in chosen:
                for t, q in chosen[w]:
                    votes[t, i - q] += 1
        found = []
        for (t, start), n in votes.items():
            if n < LEAST_VOTES:
                continue
            label, ws, keys = self.templates[t]
            share = sum(0 <= start + k < len(of) and of[start + k] == w for k, w in enumerate(ws)) / len(ws)
            if share < LEAST_SHARE:
                continue
            near = of[max(0, start - NEAR) : max(0, start + len(ws) + NEAR)]
            if all(len(k) <= len(near) and _places(near, k) for k in keys):
                found.append((label, max(start, 0), share))
        return sorted(found)


def rarity(df: DataFrame, index: Index, text: str = "text") -> dict[bytes, float]:
    """Inverse document frequency of each licence word over all rows; the result has one number for each word of the templates."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, n = Counter(), 0
        for batch in slices(batches, text):
            for t in texts_of(batch, text):
                counts.update(index.vocabulary.intersection(words(t)))
                n += 1
        yield pa.RecordBatch.from_pydict({"word": pa.array([b"", *counts], pa.binary()), "n": pa.array([n, *counts.values()], pa.int64())})

    rows = in_workers(df.select(text), run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()
    seen = {bytes(r.word): r.n for r in rows}
    total = seen.pop(b"", 0)
    return {w: math.log((1 + total) / (1 + seen.get(w, 0))) for w in index.vocabulary}


_OUT = "struct<n_words:long,n_base:long,first_word:long,last_word:long,base_labels:string,labels:string,score:double,places:array<struct<label:string,place:long,share:double>>>"
_KIND = pa.struct([
    ("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()),
    ("places", pa.list_(pa.struct([("label", pa.string()), ("place", pa.int64()), ("share", pa.float64())]))),
])


def scan(df: DataFrame, index: Index | None = None, text: str = "text", out: str = "license") -> DataFrame:
    """Adds `out`, a struct of counts, labels, score and places; drops the text."""
    index = index or Index()
    idf = rarity(df, index, text)
    shape = schema_with(df, out, _OUT, drop=text)
    sent = df.sparkSession.sparkContext.broadcast((index, idf))  # the templates and a number for each of their words

    def one(t: str, index: Index, idf: dict[bytes, float]) -> dict:
        of = words(t)
        present = index.vocabulary.intersection(of)
        base = index.base(of, present) if present else []
        own = index.matches(of, present, idf) if present else []
        return {
            "n_words": len(of), "n_base": len(base), "first_word": base[0][0] if base else None, "last_word": base[-1][0] if base else None,
            "base_labels": ",".join(sorted({b for _, b in base})), "labels": ",".join(sorted({b for _, b in base} | {x[0] for x in own})),
            "score": max([0.5 if base else 0.0, *(x[2] for x in own)]), "places": [{"label": a, "place": b, "share": c} for a, b, c in own],
        }

    def run(batches):
        for batch in slices(batches, text):
            rows = [one(t, *sent.value) for t in texts_of(batch, text)]
            yield with_column(batch, out, pa.array(rows, _KIND)).select(shape.names)

    return in_workers(df, run, shape)


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence phrases and notices in every whole text."""
    found = scan(documents(spark, sf_dir, "doc_id", "text"))
    return found.select("doc_id", *[f"license.{c}" for c in ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")])
