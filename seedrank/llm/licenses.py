"""License scans by a positional index of rare words.

Templates of licence notices are indexed by (word, position). Of each template its
rarest words (by document frequency over all texts of the scan) are indexed, so many that
the others together weigh less than the `share` that is asked for: whatever reaches it has
one of these in place. Every place of one in a text gives the template's start that
would bring the word to its place. The share of all the template's weight that stands in
place is the score, and a start is accepted only if a mandatory key phrase of the
template stands inside the stretch.

Beside that, exact phrases are counted: places where a phrase's words stand consecutively.

Defined results. Null or empty text: no words, no labels, null places, score 0.
Repeated rows are each returned, extra columns ignored.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Phrases that are counted as they stand, and their labels.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Notices as their licences ask for them, with phrases of which one must be there.
TEMPLATES = [
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", ["permission is hereby granted free of charge"]),
    ("mit", "released under the mit license", ["mit license", "mit licence"]),
    ("apache-2", "licensed under the apache license version 2 0", ["apache license"]),
    ("apache-2", "you may not use this file except in compliance with the license", ["in compliance with the license"]),
    ("gpl-3", "licensed under the gnu general public license version 3", ["gnu general public license version 3"]),
    ("gpl-2", "licensed under the gnu general public license version 2", ["gnu general public license version 2"]),
    ("lgpl", "licensed under the gnu lesser general public license", ["gnu lesser general public license"]),
    ("agpl-3", "licensed under the gnu affero general public license", ["gnu affero general public license"]),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", ["redistribution and use in source and binary forms"]),
    ("mpl-2", "subject to the terms of the mozilla public license v 2 0", ["mozilla public license"]),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", ["with or without fee is hereby granted"]),
    ("cc-by-nc", "licensed under cc by nc 4 0", ["cc by nc"]),
    ("cc-by-sa", "licensed under cc by sa 4 0", ["cc by sa"]),
    ("cc-by", "licensed under cc by 4 0", ["cc by 4"]),
    ("unlicense", "this is free and unencumbered software released into the public domain", ["unencumbered software released into the public domain"]),
    # Whole notices, as their owners ask for them at the head of a file: a template is met where most of it stands in place.
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software", ["to deal in the software without restriction", "permission notice shall be included in all copies"]),
    ("apache-2", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license", ["apache license", "licenses license 2 0"]),
    ("gpl-3", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version", ["either version 3 of the license"]),
    ("gpl-2", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version", ["either version 2 of the license"]),
    ("lgpl", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version", ["gnu lesser general public license"]),
    ("agpl-3", "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version", ["gnu affero general public license"]),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution", ["redistributions of source code must retain", "redistributions in binary form must reproduce"]),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0", ["mozilla public license"]),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies", ["with or without fee is hereby granted"]),
    ("unlicense", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means", ["unencumbered software released into the public domain"]),
]

#: Bytes that are no part of a word become spaces, A-Z become a-z; all of UTF-8 beyond ASCII is word.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(FOLD).split() if text else []


class PositionalIndex:
    def __init__(self, templates: list[tuple[str, str, list[str]]], n_docs: int, df: dict[bytes, int], share: float):
        idf = lambda w: math.log(1 + n_docs / max(1, df.get(w, 0)))  # noqa: E731  # over zero, however common the word
        self.share = share
        self.labels = [t[0] for t in templates]
        self.words = [t[1].encode().split() for t in templates]
        self.keys = [[b" " + k.encode() + b" " for k in t[2]] for t in templates]
        self.idf = {w: idf(w) for ws in self.words for w in ws}
        self.mass = [sum(self.idf[w] for w in ws) for ws in self.words]
        self.postings: dict[bytes, list[tuple[int, int]]] = defaultdict(list)
        for t, ws in enumerate(self.words):
            spare = (1 - share + 1e-9) * self.mass[t]  # what may be out of place
            for p in sorted(range(len(ws)), key=lambda p: (-self.idf[ws[p]], p)):
                if spare < 0:
                    break
                self.postings[ws[p]].append((t, p))
                spare -= self.idf[ws[p]]

    def match(self, words: list[bytes]) -> dict[str, float]:
        """The best accepted score of each label."""
        starts = {(t, i - p) for i, w in enumerate(words) if w in self.postings for t, p in self.postings[w]}
        out: dict[str, float] = {}
        for t, start in starts:
            ws = self.words[t]
            there = sum(self.idf[w] for p, w in enumerate(ws) if 0 <= start + p < len(words) and words[start + p] == w)
            score = there / self.mass[t] if self.mass[t] else 0.0
            if score >= self.share and score > out.get(self.labels[t], 0.0):
                stretch = b" " + b" ".join(words[max(0, start - 2) : start + len(ws) + 2]) + b" "
                if any(k in stretch for k in self.keys[t]):
                    out[self.labels[t]] = min(1.0, score)
        return out


def phrase_places(words: list[bytes], phrases: dict[str, str]) -> list[tuple[int, str]]:
    """(first word, label) of every place of every phrase, overlapping ones too."""
    joined = b" " + b" ".join(words) + b" "
    out = []
    for phrase, label in phrases.items():
        sought = b" " + phrase.encode() + b" "
        at, upto, word = joined.find(sought), 0, 0
        while at >= 0:
            word, upto = word + joined.count(b" ", upto, at), at
            out.append((word, label))
            at = joined.find(sought, at + 1)
    return out


def word_frequencies(docs: DataFrame, text: str, vocabulary: set[bytes]) -> tuple[int, dict[bytes, int]]:
    """Texts in all, and texts with each word of the vocabulary, over the whole table."""
    wanted = frozenset(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df: Counter = Counter()
        n = 0
        for b in batches:
            for t in b.column(0):
                df.update(wanted.intersection(words_of(t.as_py())))
                n += 1
        yield pa.RecordBatch.from_arrays([pa.array(["", *(w.decode() for w in df)], pa.string()), pa.array([n, *df.values()], pa.int64())], names=["word", "n"])

    rows = docs.select(F.col(text).cast("binary")).mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()  # a row for each word of the templates
    counts = {r["word"].encode(): r["n"] for r in rows}
    return counts.pop(b"", 0), counts


def scan_licenses(docs: DataFrame, *, key: str = "doc_id", text: str = "text", templates: list | None = None, phrases: dict[str, str] | None = None, share: float = 0.7) -> DataFrame:
    """key, n_words, n_base, first_word, last_word, base_labels, labels, score of every row."""
    templates, phrases = TEMPLATES if templates is None else templates, PHRASES if phrases is None else phrases
    n, df = word_frequencies(docs, text, {w for t in templates for w in t[1].encode().split()})
    index = PositionalIndex(templates, n, df, share)
    base = docs.select(F.col(key).alias("__key"), F.col(text).cast("binary").alias("__text"))
    kinds = [("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for t in b.column("__text"):
                words = words_of(t.as_py())
                places = phrase_places(words, phrases)
                more = index.match(words)
                sure = {label for _, label in places}
                at = [i for i, _ in places]
                rows.append((len(words), len(places), min(at, default=None), max(at, default=None), ",".join(sorted(sure)), ",".join(sorted(sure | set(more))), 1.0 if sure else max(more.values(), default=0.0)))
            columns = list(zip(*rows, strict=True)) or [[]] * len(kinds)
            yield pa.RecordBatch.from_arrays([b.column("__key"), *(pa.array(c, k) for c, (_, k) in zip(columns, kinds, strict=True))], names=[key, *(k for k, _ in kinds)])

    return base.mapInArrow(run, f"`{key}` {base.schema[0].dataType.simpleString()}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")
