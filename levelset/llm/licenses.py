"""License scans: an exact set-similarity join of text blocks with license templates.

A block is any run of a text's words that is a quarter longer than the template (eight words at
least), at every start. A block meets a template when it holds at least the threshold's share of the
template's distinct words. To find every such pair without comparing all, words are ordered by their global
frequency, counted over all texts: a block must hold one of the rarest |T| - need + 1 words of a
template (prefix filter), and around such a word there must be enough of the template's words
(length filter) that are no rarer than the rarest of them in that order (positional filter). What passes is verified
exactly, by sliding the block over the template's words. So a full license text is found at any
offset, with a quarter of its length in other words between.
Fixed phrases are found beside it, and their labels always stay.

Defined results. Null and empty texts: no words, no places, no labels, score 0.
Rows that repeat give rows each. An empty table gives an empty result. Further
columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.llm.common import per_text, table, text_steps

#: Phrases that always count, and their labels.
PHRASES = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))
#: Labels and the statements that stand for them.
TEMPLATES = (
    ("agpl", "GNU Affero General Public License"),
    ("apache-2.0", "Licensed under the Apache License, Version 2.0"),
    ("apache-2.0", "You may not use this file except in compliance with the License. You may obtain a copy of the License at www apache org"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. This software is provided by the copyright holders and contributors as is and any express or implied warranties, including, but not limited to, the implied warranties of merchantability and fitness for a particular purpose are disclaimed"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0"),
    ("cc-by-nc", "licensed under a Creative Commons Attribution NonCommercial 4.0 International License"),
    ("cc-by-sa", "Licensed under CC BY-SA 4.0"),
    ("cc-by-sa", "licensed under a Creative Commons Attribution ShareAlike 4.0 International License"),
    ("cc0", "To the extent possible under law the author has waived all copyright and related or neighboring rights to this work"),
    ("gpl", "This work is licensed under the GNU General Public License, version 3"),
    ("gpl", "This program is free software: you can redistribute it and modify it under the terms of the GNU General Public License"),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. The software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness. In no event shall the author be liable for any special, direct, indirect, or consequential damages or any damages whatsoever resulting from loss of use, data or profits, whether in an action of contract, negligence or other tortious action, arising out of or in connection with the use or performance of this software"),
    ("lgpl", "licensed under the GNU Lesser General Public License"),
    ("mit", "Released under the MIT License"),
    ("mit", "Licensed under the MIT License"),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. The Software is provided as is, without warranty of any kind, express or implied, including but not limited to the warranties of merchantability, fitness for a particular purpose and noninfringement. In no event shall the authors or copyright holders be liable for any claim, damages or other liability, whether in an action of contract, tort or otherwise, arising from, out of or in connection with the Software or the use or other dealings in the Software"),
    ("mpl-2.0", "Licensed under the Mozilla Public License, Version 2.0"),
    ("proprietary", "No part of this publication may be reproduced, distributed or transmitted in any form without the prior written permission of the publisher"),
)
#: Share of a template's distinct words that a block must hold; a block is longer than its template by the larger of
#: its fourth part and so many words.
THRESHOLD, SLACK = 0.9, 8

#: Bytes to words: A-Z lower-cased; digits, a-z and all bytes of other scripts stay; the rest parts words.
_TO_WORDS = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words_of(text: str) -> list[bytes]:
    """Words of the contract, as UTF-8 bytes."""
    return text.encode("utf-8", "surrogatepass").translate(_TO_WORDS).split()


def reach(words: int) -> int:
    """Words of a block for a template of so many."""
    return words + max(words // 4, SLACK)


def vocabulary(templates=TEMPLATES) -> dict[bytes, int]:
    """All words of templates and phrases, numbered."""
    every = sorted({w for _, t in (*templates, *((b, a) for a, b in PHRASES)) for w in words_of(t)})
    return {w: k for k, w in enumerate(every)}


def global_frequencies(docs: DataFrame, words: dict[bytes, int]) -> np.ndarray:
    """How often each word of the (bounded) vocabulary stands in all texts."""
    schema = pa.schema([("word", pa.int32()), ("n", pa.int64())])

    def run(batches):
        total: Counter = Counter()
        for batch in batches:
            for step in text_steps(batch):
                for t in step.column(0).to_pylist():
                    total.update(filter(words.__contains__, words_of(t or "")))
        yield pa.RecordBatch.from_arrays([pa.array([words[w] for w in total], pa.int32()), pa.array(list(total.values()), pa.int64())], schema=schema)

    rows = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "word int, n long")
    out = np.zeros(len(words), np.int64)
    for r in rows.groupBy("word").agg(F.sum("n").alias("n")).collect():  # at most a row per vocabulary word
        out[r["word"]] = r["n"]
    return out


class Join:
    """Templates as word sets in global order, with their prefixes."""

    def __init__(self, words: dict[bytes, int], frequency: np.ndarray, templates=TEMPLATES, threshold: float = THRESHOLD):
        self.words, self.labels = words, [label for label, _ in templates]
        rank = np.empty(len(words), np.int64)
        rank[np.lexsort((np.arange(len(words)), frequency))] = np.arange(len(words))
        self.rank = rank
        self.sets = [sorted({int(rank[words[w]]) for w in words_of(t)}) for _, t in templates]
        self.need = [math.ceil(threshold * len(s) - 1e-9) for s in self.sets]
        self.reach = [reach(len(words_of(t))) for _, t in templates]
        self.prefix: dict[int, list[int]] = {}
        self.member = np.zeros((len(templates), len(words) + 1), bool)
        for k, s in enumerate(self.sets):
            self.member[k, s] = True
            for w in s[: len(s) - self.need[k] + 1]:
                self.prefix.setdefault(w, []).append(k)
        self.starts = np.zeros(len(words) + 1, bool)
        self.starts[list(self.prefix)] = True

    def best(self, ranks: np.ndarray) -> dict[int, float]:
        """Templates that some block of a text meets, with the largest share; ``ranks``: a rank per word, -1 for others."""
        found: dict[int, float] = {}
        hits = np.flatnonzero(self.starts[ranks])
        if not len(hits):
            return found
        near: dict[int, list[int]] = {}
        for h in hits.tolist():
            for k in self.prefix[int(ranks[h])]:
                near.setdefault(k, []).append(h)
        for k, at in near.items():
            span, need, done = self.reach[k], self.need[k], 0
            places = np.flatnonzero(self.member[k][ranks])
            held = ranks[places]
            i = 0
            while i < len(at):  # hits whose blocks touch are one region
                j = i
                while j + 1 < len(at) and at[j + 1] - at[j] < span:
                    j += 1
                a, b = np.searchsorted(places, (at[i] - span + 1, at[j] + span))
                rarest = ranks[at[i : j + 1]].min()
                inside = held[a:b]
                if len(np.unique(inside[inside >= rarest])) >= need:
                    done = max(done, _fullest(places[a:b].tolist(), inside.tolist(), span))
                i = j + 1
            if done >= need:
                found[k] = done / len(self.sets[k])
        return found


def _fullest(places: list[int], words: list[int], span: int) -> int:
    """The most distinct words that any run of ``span`` places holds."""
    count: dict[int, int] = {}
    best = low = 0
    for p, w in zip(places, words):
        count[w] = count.get(w, 0) + 1
        while p - places[low] >= span:
            v = words[low]
            count[v] -= 1
            if not count[v]:
                del count[v]
            low += 1
        best = max(best, len(count))
    return best


def _scan(join: Join, keys: list, texts: list[str]) -> dict:
    out: dict = {k: [] for k in ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")}
    get = join.words.get
    table_ = np.append(join.rank, -1)
    phrases = [([join.rank[join.words[w]] for w in words_of(p)], label) for p, label in PHRASES]
    for t in texts:
        words = words_of(t)
        ranks = table_[np.fromiter((get(w, -1) for w in words), np.int64, len(words))]
        places, base = [], set()
        for parts, label in phrases:
            at = np.flatnonzero(ranks == parts[0])
            for k, w in enumerate(parts[1:], 1):
                at = at[at + k < len(ranks)]
                at = at[ranks[at + k] == w]
            if len(at):
                base.add(label)
                places.append(at)
        met = join.best(ranks)
        labels = base | {join.labels[k] for k in met}
        out["n_words"].append(len(words))
        out["n_base"].append(sum(map(len, places)))
        out["first_word"].append(int(min(p[0] for p in places)) if places else None)
        out["last_word"].append(int(max(p[-1] for p in places)) if places else None)
        out["base_labels"].append(",".join(sorted(base)))
        out["labels"].append(",".join(sorted(labels)))
        out["score"].append(1.0 if base else max(met.values(), default=0.0))
    return out | {"doc_id": keys}


def license_scan(docs: DataFrame, templates=TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score for every row of ``docs``."""
    words = vocabulary(templates)
    join = Join(words, global_frequencies(docs, words), templates, threshold)
    kind = dict(docs.dtypes)["doc_id"]
    return per_text(docs, lambda k, t: _scan(join, k, t), f"doc_id {kind}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")


def op6_license_scan(spark, sf_dir):
    return license_scan(table(spark, sf_dir, "documents"))
