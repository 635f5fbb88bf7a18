"""License scans with a positional index of rare licence words.

Templates are public licence notices. Their words' document frequencies are counted over the whole corpus; of every template the words of its
mandatory phrase with the highest inverse document frequency are in the postings, every pair of a place in the file and a place in a
template votes for the offset between them, and the offsets with enough votes are candidates. So what else a file holds takes no vote from
a template, and a phrase that stands in the file is always a candidate. A candidate counts if the
template's mandatory phrase stands where the offset says; its score is the share of the template's words that stand in
place. Beside this the three base phrases are searched as such.

Defined results: a null text counts as empty; without words all counts are 0, places null, labels empty and the score 0. Very long texts are
read whole, each of several notices is found; ties of rarity go by the word. Repeated rows and null ids pass through. An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import documents, map_rows

#: Base phrases and their labels.
PHRASES = ((b"cc by", "cc-by"), (b"general public license", "gpl"), (b"all rights reserved", "reserved"))


@dataclass(frozen=True)
class Template:
    label: str
    text: str
    phrase: str  # mandatory key phrase, as words


#: Public licence notices as their publishers print them, as words, with the phrase that each must hold.
TEMPLATES = (
    Template("apache-2.0", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied", "apache license version 2"),
    Template("mit", "the mit license mit", "mit license"),
    Template("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so", "permission is hereby granted free of charge"),
    Template("gpl-3.0", "gnu general public license version 3 29 june 2007 copyright c 2007 free software foundation inc https fsf org everyone is permitted to copy and distribute verbatim copies of this license document but changing it is not allowed", "gnu general public license version 3"),
    Template("gpl-3.0", "it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version this program is distributed in the hope that it will be useful but without any warranty", "gnu general public license as published by the free software foundation either version 3"),
    Template("gpl-2.0", "gnu general public license version 2 june 1991 copyright c 1989 1991 free software foundation inc", "gnu general public license version 2"),
    Template("gpl-2.0", "it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version this program is distributed in the hope that it will be useful but without any warranty", "gnu general public license as published by the free software foundation either version 2"),
    Template("lgpl", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation", "gnu lesser general public license"),
    Template("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer", "redistribution and use in source and binary forms"),
    Template("cc-by-nc-4.0", "creative commons attribution noncommercial 4 0 international public license", "attribution noncommercial 4 0 international"),
    Template("cc-by-nc-4.0", "cc by nc 4 0", "cc by nc 4"),
    Template("cc-by-sa-4.0", "creative commons attribution sharealike 4 0 international public license", "attribution sharealike 4 0 international"),
    Template("cc-by-sa-4.0", "cc by sa 4 0", "cc by sa 4"),
    Template("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0", "mozilla public license"),
    Template("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies", "permission to use copy modify and or distribute this software"),
    Template("unlicense", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means", "free and unencumbered software"),
)
#: Words of highest IDF of a template's phrase that are looked up in a file, and the share of them that must agree on an offset.
RARE_WORDS, MIN_VOTES = 8, 0.5

_KEEP = bytes(b if 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 else 0x20 for b in range(256))


def words(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z) words: digits, letters and everything beyond ASCII."""
    return (text or "").encode("utf-8", "replace").lower().translate(_KEEP).split()


VOCABULARY = frozenset(w for t in TEMPLATES for w in t.text.encode().split())


def word_counts(docs: DataFrame) -> dict[bytes, int]:
    """In how many of all documents each licence word occurs; the driver gets one row a licence word, and b'' has the number of documents."""

    def make():
        def work(cols):
            tally: dict[bytes, int] = {b"": len(cols[0])}
            for t in cols[0]:
                for w in VOCABULARY.intersection(words(t)):
                    tally[w] = tally.get(w, 0) + 1
            return list(tally.items())

        return work

    counted = map_rows(docs.select("text"), make, "word binary, n bigint").groupBy("word").agg(F.sum("n").alias("n"))
    return {bytes(r["word"]): r["n"] for r in counted.collect()}


class Index:
    """Postings of the rare words of each template's phrase: word -> (template, place in the template), with the words' IDF."""

    def __init__(self, counts: dict[bytes, int]):
        n = counts.get(b"", 0)
        self.idf = {w: math.log((n + 1) / (counts.get(w, 0) + 1)) for w in VOCABULARY}
        self.templates = [(t.label, t.text.encode().split(), t.phrase.encode().split()) for t in TEMPLATES]
        self.postings: dict[bytes, list[tuple[int, int]]] = {}
        self.at = [next(q for q in range(len(b)) if b[q : q + len(p)] == p) for _, b, p in self.templates]
        self.least: list[float] = []  # votes that a candidate needs; where the phrase stands, each of its rare words votes
        for k, (_, _, phrase) in enumerate(self.templates):
            rare = sorted(set(phrase), key=lambda w: (-self.idf[w], w))[:RARE_WORDS]
            self.least.append(MIN_VOTES * len(rare))
            for q, w in enumerate(phrase, self.at[k]):
                if w in rare:
                    self.postings.setdefault(w, []).append((k, q))

    def match(self, file: list[bytes]) -> list[tuple[str, float]]:
        """(label, share of the template in place) of every template found."""
        if self.postings.keys().isdisjoint(file):
            return []
        votes: dict[tuple[int, int], int] = {}
        for p, w in enumerate(file):
            for k, q in self.postings.get(w, ()):
                votes[k, p - q] = votes.get((k, p - q), 0) + 1
        found: dict[str, float] = {}
        for (k, off), n in votes.items():
            label, body, phrase = self.templates[k]
            if n < self.least[k]:
                continue
            begin = off + self.at[k]
            if begin >= 0 and file[begin : begin + len(phrase)] == phrase:
                share = sum(1 for q, w in enumerate(body) if 0 <= off + q < len(file) and file[off + q] == w) / len(body)
                found[label] = max(found.get(label, 0.0), share)
        return sorted(found.items())


def base_places(file: list[bytes]) -> tuple[list[int], list[str]]:
    """Starts of all base phrases (words from 0), and the labels found."""
    if not {b"cc", b"general", b"rights"}.intersection(file):
        return [], []
    buf = b" " + b" ".join(file) + b" "
    places, labels = [], []
    for phrase, label in PHRASES:
        at = buf.find(b" " + phrase + b" ")
        if at >= 0:
            labels.append(label)
        before = seen = 0
        while at >= 0:
            before, seen = before + buf.count(b" ", seen, at), at
            places.append(before)
            at = buf.find(b" " + phrase + b" ", at + 1)
    return places, labels


def scan(docs: DataFrame) -> DataFrame:
    counts = word_counts(docs)

    def make():
        index = Index(counts)

        def work(cols):
            rows = []
            for doc_id, text in zip(*cols):
                file = words(text)
                places, base = base_places(file)
                own = index.match(file)
                score = max([s for _, s in own] + [1.0] * bool(base), default=0.0)
                rows.append((doc_id, len(file), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(base)), ",".join(sorted({*base, *(x for x, _ in own)})), score))
            return rows

        return work

    schema = "doc_id bigint, n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels string, labels string, score double"
    return map_rows(docs.select(F.col("doc_id").cast("bigint"), "text"), make, schema)


def op10_license_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir))
