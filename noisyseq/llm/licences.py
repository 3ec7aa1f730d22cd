"""Licence scans by a positional index of rare words.

Templates of public licence notices are indexed by word: (template, position). A
document looks up only words of that index. Every mandatory phrase is anchored at its
rarest word, by inverse document frequency over the whole table: each occurrence of
that word says where the template would begin, and the phrase must stand at its exact
relative position there. So every place is found, whatever else the document holds.
Then all words of the template vote: those in place must be enough, and their share is
the score. The base phrases are templates that consist of their mandatory phrase.

Null and empty texts have no words, no labels and score 0. Whole texts are read,
repeated rows judged alike; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.llm.common import in_pieces, whole_texts, with_text_columns

# The base phrases with their labels, then opening words of public licence notices.
BASE_PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
NOTICES = {
    "mit": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction",
    "apache-2": "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at",
    "cc-by-nc": "licensed under the creative commons attribution noncommercial license",
    "cc-by": "this work is licensed under a creative commons attribution 4 0 international license",
    "cc-by-sa": "licensed under the creative commons attribution sharealike license",
    "cc0": "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work",
    "gpl": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation",
    "gpl-3": "this work is licensed under the gnu general public license version 3",
    "gpl-2": "under the terms of the gnu general public license version 2",
    "lgpl": "under the terms of the gnu lesser general public license as published by the free software foundation",
    "agpl": "under the terms of the gnu affero general public license as published by the free software foundation",
    "bsd": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "mpl-2": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "isc": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted",
    "unlicense": "this is free and unencumbered software released into the public domain",
    "all-rights-reserved": "all rights reserved",
}
KEY_PHRASES = {
    "mit": ["permission is hereby granted free of charge"],
    "apache-2": ["apache license version 2"],
    "cc-by-nc": ["creative commons attribution noncommercial"],
    "cc-by": ["creative commons attribution 4 0 international"],
    "cc-by-sa": ["creative commons attribution sharealike"],
    "cc0": ["waived all copyright and related"],
    "gpl": ["gnu general public license"],
    "gpl-3": ["gnu general public license version 3"],
    "gpl-2": ["gnu general public license version 2"],
    "lgpl": ["gnu lesser general public license"],
    "agpl": ["gnu affero general public license"],
    "bsd": ["redistribution and use in source and binary forms"],
    "mpl-2": ["mozilla public license v 2 0"],
    "isc": ["permission to use copy modify and or distribute this software"],
    "unlicense": ["free and unencumbered software released into the public domain"],
    "all-rights-reserved": ["all rights reserved"],
}
#: Words in place that a template needs, or all words of a shorter one.
LEAST_VOTES = 3
#: A-Z to a-z; digits, letters and bytes beyond ASCII stay, everything else separates words.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(FOLD).split()


@dataclass
class Template:
    label: str
    words: list[bytes]
    #: (position, words) of each mandatory phrase
    phrases: list[tuple[int, list[bytes]]]
    base: bool = False


def template(label: str, notice: str, phrases: list[str], base: bool = False) -> Template:
    words = words_of(notice)
    found = []
    for phrase in map(words_of, phrases):
        spots = [i for i in range(len(words)) if words[i : i + len(phrase)] == phrase]
        if not spots:
            raise ValueError(f"{label}: its notice lacks {phrase}")
        found.append((spots[0], phrase))
    return Template(label, words, found, base)


def public_templates() -> list[Template]:
    base = [template(label, phrase, [phrase], True) for phrase, label in BASE_PHRASES.items()]
    return base + [template(label, notice, KEY_PHRASES[label]) for label, notice in NOTICES.items()]


@dataclass
class RareWordIndex:
    """Anchors of the templates' mandatory phrases, by how rare each word is in the table."""

    templates: list[Template]
    idf: dict[bytes, float] = field(default_factory=dict)

    def __post_init__(self) -> None:
        rare = lambda w: self.idf.get(w, math.inf)
        #: (template, position, phrase, the anchor's place in it) of each mandatory phrase, by its rarest word
        self.anchors: dict[bytes, list[tuple[int, int, list[bytes], int]]] = defaultdict(list)
        for t, own in enumerate(self.templates):
            for at, phrase in own.phrases:
                i = max(range(len(phrase)), key=lambda k: (rare(phrase[k]), -k))
                self.anchors[phrase[i]].append((t, at, phrase, i))

    def scan(self, words: list[bytes]) -> tuple[list[tuple[int, str]], dict[str, float]]:
        """(start, label) of each base place; label -> share of the template's words found in place, for verified templates."""
        places: dict[tuple[int, int], None] = {}
        for i, w in enumerate(words):
            for t, at, phrase, k in self.anchors.get(w, ()):
                if i >= k and words[i - k : i - k + len(phrase)] == phrase:
                    places[t, i - k - at] = None
        base: list[tuple[int, str]] = []
        best: dict[str, float] = {}
        for t, start in places:
            own = self.templates[t]
            if own.base:
                base.append((start, own.label))
                continue
            low = max(0, -start)
            here = words[max(start, 0) : start + len(own.words)]
            votes = sum(a == b for a, b in zip(own.words[low:], here, strict=False))
            if votes >= min(LEAST_VOTES, len(own.words)):
                best[own.label] = max(best.get(own.label, 0.0), votes / len(own.words))
        return base, best


def document_frequencies(docs: DataFrame, words: set[bytes]) -> tuple[int, dict[bytes, int]]:
    """Rows of the table, and in how many of them each index word stands; as many sums as the index has words."""
    schema = T.StructType([T.StructField("word", T.BinaryType()), T.StructField("n", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[bytes] = Counter()
        for whole in batches:
            for batch in in_pieces(whole, 0):
                for text in batch.column(0).to_pylist():
                    held.update(words.intersection(words_of(text)))
                    held[b""] += 1
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.binary()), pa.array(list(held.values()), pa.int64())], names=schema.names)

    rows = whole_texts(docs).select("text").mapInArrow(run, schema).groupBy("word").agg(F.sum("n").alias("n")).collect()
    found = {bytes(w): n for w, n in rows}
    return found.pop(b"", 0), found


def fitted_index(docs: DataFrame, templates: list[Template] | None = None) -> RareWordIndex:
    templates = templates or public_templates()
    words = {w for t in templates for w in t.words}
    rows, held = document_frequencies(docs, words)
    return RareWordIndex(templates, {w: math.log((rows + 1) / (held.get(w, 0) + 1)) for w in words})


def scan_licences(docs: DataFrame, templates: list[Template] | None = None) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, matches (label and share of each)."""
    index = fitted_index(docs, templates)

    def compute(texts: list[str]) -> list:
        rows = []
        for text in texts:
            words = words_of(text)
            base, best = index.scan(words)
            starts, own = [s for s, _ in base], {label for _, label in base}
            labels = sorted(own | best.keys())
            score = 1.0 if own else max(best.values(), default=0.0)
            matches = [{"label": x, "share": best.get(x, 1.0)} for x in labels]
            rows.append((len(words), len(base), min(starts, default=None), max(starts, default=None), ",".join(sorted(own)), ",".join(labels), score, matches))
        return [list(c) for c in zip(*rows, strict=True)] or [[]] * len(fields)

    match = T.StructType([T.StructField("label", T.StringType()), T.StructField("share", T.DoubleType())])
    long, string = (T.LongType(), pa.int64()), (T.StringType(), pa.string())
    fields = [(n, *long) for n in ("n_words", "n_base", "first_word", "last_word")] + [(n, *string) for n in ("base_labels", "labels")]
    fields += [("score", T.DoubleType(), pa.float64()), ("matches", T.ArrayType(match), pa.list_(pa.struct([("label", pa.string()), ("share", pa.float64())])))]
    return with_text_columns(whole_texts(docs), compute, fields, keep_text=False)


def op5_rare_word_licences(docs: DataFrame) -> DataFrame:
    return scan_licences(docs).drop("matches")
