"""License scan by a positional index of rare tokens. Native.

Templates are texts of licences and of the notices that name them, each with a phrase that must be there word for
word. The index posts every word of every template with its relative position, and the IDF of these words from
document counts over the whole corpus. A template can be looked up by the highest-IDF word of its phrase.

In a file, its licence words with the highest IDF are looked up: each of their places, less the posted relative
position, is a place at which a template would begin. There the template's other postings are intersected with the file
by relative position; the share of them that is met is the score, and places that meet less than ``least`` of them
are dropped. Of what is left the mandatory phrase is verified word for word. Base phrases are templates that are their own
phrase and must be met in full.

Defined results: null and empty texts have no words, no labels and score 0. A template may begin before the text or
end behind it; words that aren't there aren't met. Repeated rows give repeated rows. Texts of any length are scanned
whole. Extra columns of any name don't matter. Without documents the result is empty. Of equally rare words the first in the
alphabet is looked up; of places with the same share all count.
"""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import py_words, words

#: Base phrases and their labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
#: Texts of public licences and notices, (label, text, mandatory phrase).
TEMPLATES = [
    (
        "mit",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
        "permission is hereby granted free of charge",
    ),
    (
        "isc",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
        "permission to use copy modify",
    ),
    (
        "bsd",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
        "redistribution and use in source and binary forms",
    ),
    (
        "apache",
        "you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
        "you may not use this file except in compliance with the license",
    ),
    (
        "gpl",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "under the terms of the gnu general public license",
    ),
    (
        "lgpl",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation",
        "under the terms of the gnu lesser general public license",
    ),
    (
        "agpl",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation",
        "under the terms of the gnu affero general public license",
    ),
    (
        "mpl",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
        "the terms of the mozilla public license",
    ),
    (
        "unlicense",
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
        "free and unencumbered software",
    ),
    (
        "zlib",
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely",
        "provided as is without any express or implied warranty",
    ),
    ("lgpl", "licensed under the GNU Lesser General Public License", "lesser general public license"),
    ("agpl", "licensed under the GNU Affero General Public License", "affero general public license"),
    ("gpl", "licensed under the GNU General Public License, version 3", "gnu general public license"),
    ("apache", "licensed under the Apache License, Version 2.0", "the apache license"),
    ("mit", "released under the MIT License", "the mit license"),
    ("mit", "licensed under the MIT License", "the mit license"),
    ("bsd", "licensed under the BSD License", "the bsd license"),
    ("mpl", "licensed under the Mozilla Public License", "mozilla public license"),
    ("cc-by-nc", "licensed under CC BY-NC 4.0", "cc by nc"),
    ("cc-by-sa", "licensed under CC BY-SA 4.0", "cc by sa"),
    ("cc-by-sa", "Creative Commons Attribution-ShareAlike", "commons attribution sharealike"),
    ("cc-by", "licensed under a Creative Commons Attribution", "creative commons attribution"),
]
#: The least share of a template's postings that must be met.
LEAST = 0.6


class Index:
    """postings: word -> (template, relative position); templates: (label, words, phrase, place of the phrase, is base)."""

    def __init__(self, templates=TEMPLATES, base=BASE):
        self.templates: list[tuple[str, list[str], list[str], int, bool]] = []
        for label, text, phrase, is_base in [(label, p, p, True) for p, label in base.items()] + [(*t, False) for t in templates]:
            whole, part = py_words(text), py_words(phrase)
            lead = next(i for i in range(len(whole)) if whole[i : i + len(part)] == part)
            self.templates.append((label, whole, part, lead, is_base))
        self.postings: dict[str, list[tuple[int, int]]] = defaultdict(list)
        for k, (_, whole, *_) in enumerate(self.templates):
            for rel, word in enumerate(whole):
                self.postings[word].append((k, rel))

    def keys(self) -> list[str]:
        """The words of the mandatory phrases: of these the rarest are looked up."""
        return sorted({w for _, _, phrase, *_ in self.templates for w in phrase})

    def looked_up(self, df: dict[str, int]) -> list[tuple[str, int]]:
        """For each template the highest-IDF word of its phrase, and where the template has it inside the phrase."""
        rarest = [min(phrase, key=lambda w: (df.get(w, 0), w)) for _, _, phrase, *_ in self.templates]
        inside = lambda k, rel: self.templates[k][3] <= rel < self.templates[k][3] + len(self.templates[k][2])
        return [(w, min(rel for at, rel in self.postings[w] if at == k and inside(k, rel))) for k, w in enumerate(rarest)]


def document_counts(docs: DataFrame, text_col: str, vocabulary: list[str]) -> dict[str, int]:
    """In how many documents each word of the fixed vocabulary is; a row per word reaches the driver."""
    present = F.array_distinct(F.filter("w", lambda x: x.isin(*vocabulary)))
    counts = docs.select(words(F.col(text_col)).alias("w")).select(F.explode(present).alias("word")).groupBy("word").count()
    return {r["word"]: r["count"] for r in counts.collect()}


def _met(template: list[str], start: Column) -> Column:
    """The share of a template's postings that a file meets at their relative positions."""
    hit = F.transform(F.array(*map(F.lit, template)), lambda t, j: F.when(F.get("w", start + j) == t, 1).otherwise(0))
    return F.aggregate(hit, F.lit(0), lambda a, b: a + b) / F.lit(len(template))


def _begins(template: list[str], phrase: list[str], lead: int, word: str, rel: int, least: float) -> Column:
    """(start, share) where a template begins: look up a word, intersect the postings, verify the phrase."""
    starts = F.transform(F.filter("at", lambda i: F.get("w", i) == word), lambda i: i - rel)
    shares = F.transform(starts, lambda s: F.struct(s.alias("start"), _met(template, s).alias("share")))
    enough = F.filter(shares, lambda x: x["share"] >= least - 1e-9)
    words_at = lambda at: F.slice("w", F.greatest(at, F.lit(0)) + 1, F.lit(len(phrase)))
    return F.filter(enough, lambda x: (x["start"] + lead >= 0) & (words_at(x["start"] + lead) == F.array(*map(F.lit, phrase))))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = LEAST, index: Index | None = None) -> DataFrame:
    """One row per document: id, n_words, base_places (sorted starts), base_labels, labels (sorted arrays), score."""
    index = index or Index()
    df = document_counts(docs, text_col, index.keys())
    looked_up = index.looked_up(df)

    rows = docs.select(F.col(id_col).alias(id_col), words(F.col(text_col)).alias("w"))
    places = F.filter(F.transform("w", lambda x, i: F.when(x.isin(*sorted({w for w, _ in looked_up})), i)), lambda i: i.isNotNull())
    rows = rows.select(id_col, "w", F.size("w").cast("long").alias("n_words"), places.alias("at"))

    found = []
    for k, ((_, template, phrase, lead, is_base), (word, rel)) in enumerate(zip(index.templates, looked_up, strict=True)):
        found.append(_begins(template, phrase, lead, word, rel, 1.0 if is_base else least).alias(f"p{k}"))
    rows = rows.select(id_col, "n_words", *found)

    base = [k for k, t in enumerate(index.templates) if t[4]]
    named = lambda which: F.array_sort(F.array_distinct(F.array_compact(F.array(*[F.when(F.size(f"p{k}") > 0, index.templates[k][0]) for k in which]))))
    return rows.select(
        id_col,
        "n_words",
        F.array_sort(F.concat(*[F.transform(f"p{k}", lambda x: x["start"]) for k in base])).alias("base_places"),
        named(base).alias("base_labels"),
        named(range(len(index.templates))).alias("labels"),
        F.greatest(*[F.coalesce(F.array_max(F.transform(f"p{k}", lambda x: x["share"])), F.lit(0.0)) for k in range(len(index.templates))]).cast("double").alias("score"),
    )
