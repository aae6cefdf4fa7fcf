"""License scan: exact set-similarity join of text blocks with license templates.

A template's words and a block's words are sets; a block matches if it holds
at least ``THRESHOLD`` of the template's words. Words are ordered by how many
blocks of the whole corpus hold them, rarest first. A block that matches must
hold one of the template's first n - ceil(THRESHOLD * n) + 1 words in that
order (prefix filter), must have as many words as the overlap needs (length
filter), and, from the place of the first common word on, both sides must have
enough words left (positional filter); what passes is counted exactly. The
filters only save work, so the answer doesn't depend on the order.

Short notices are sought in lines, long texts in paragraphs (parted by empty
lines). A template whose words are all in another one that the same block
matches is not reported. Beside this, the base phrases are found at every
place where their words stand next to each other.

Defined results: a null or empty text has no words, no label and score 0;
repeated rows are each scanned; without templates only the base phrases are
found; other columns are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm.textkit import Words, columns, freed, pieces, texts_of

THRESHOLD = 0.9
#: Templates of so many different words are sought in paragraphs, others in lines.
LONG_TEMPLATE = 12

# The base phrases, and public license notices by label.
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
TEMPLATES = [
    ("mit", "Released under the MIT License"),
    ("mit", "This project is licensed under the MIT License"),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction"),
    ("apache", "Licensed under the Apache License, Version 2.0"),
    ("apache", "You may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"),
    ("gpl", "This work is licensed under the GNU General Public License, version 3"),
    ("gpl", "Licensed under the GNU General Public License, version 2"),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("lgpl", "Licensed under the GNU Lesser General Public License"),
    ("agpl", "Licensed under the GNU Affero General Public License"),
    ("bsd", "Released under the BSD License"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("mpl", "This Source Code Form is subject to the terms of the Mozilla Public License"),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("unlicense", "This is free and unencumbered software released into the public domain"),
    ("cc-by", "Licensed under CC BY 4.0"),
    ("cc-by-sa", "Licensed under CC BY-SA 4.0"),
    ("cc-by-nc", "Licensed under CC BY-NC 4.0"),
    ("cc-by-nc-sa", "Licensed under CC BY-NC-SA 4.0"),
    ("cc-by-nd", "Licensed under CC BY-ND 4.0"),
]


class Templates:
    """Templates over a vocabulary of word hashes, in the order of the words' block counts."""

    def __init__(self, templates=TEMPLATES, threshold: float = THRESHOLD, counts: dict[int, int] | None = None):
        self.given, self.threshold = templates, threshold
        words = Words([t for _, t in templates])
        hashes = words.hashes()
        sets = [np.unique(hashes[words.first[k] : words.first[k + 1]]) for k in range(len(templates))]
        vocabulary = np.unique(np.concatenate(sets)) if sets else np.zeros(0, np.uint64)
        count = np.array([(counts or {}).get(int(h.view(np.int64)), 0) for h in vocabulary], np.int64)
        order = np.lexsort((vocabulary, count))
        self.vocabulary = vocabulary
        self.rank = np.empty(len(vocabulary), np.int64)
        self.rank[order] = np.arange(len(vocabulary))
        self.labels = [label for label, _ in templates]
        self.members = [np.sort(self.rank[np.searchsorted(vocabulary, s)]) for s in sets]
        self.sizes = np.array([len(m) for m in self.members])
        self.needs = [math.ceil(threshold * len(m) - 1e-9) for m in self.members]
        self.wide = self.sizes >= LONG_TEMPLATE
        #: word rank -> (template, place) where the word is in the template's prefix
        self.prefix: dict[int, list[tuple[int, int]]] = {}
        for k, (m, need) in enumerate(zip(self.members, self.needs, strict=True)):
            for place in range(len(m) - need + 1 if len(m) else 0):
                self.prefix.setdefault(int(m[place]), []).append((k, place))
        self.in_prefix = np.zeros(len(vocabulary), bool)
        self.in_prefix[list(self.prefix)] = True
        self.inside = [{j for j in range(len(templates)) if j != k and set(self.members[k].tolist()) < set(self.members[j].tolist())} for k in range(len(templates))]

    def ranks(self, words: Words) -> np.ndarray:
        """Each word's rank; -1 outside the vocabulary."""
        hashes = words.hashes()
        if not len(self.vocabulary):
            return np.full(len(hashes), -1)
        at = np.minimum(np.searchsorted(self.vocabulary, hashes), len(self.vocabulary) - 1)
        return np.where(self.vocabulary[at] == hashes, self.rank[at], -1)


def block_numbers(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Of each word, its line and its paragraph, counted over the chunk."""
    line = words.buf == 10
    empty = line.copy()
    empty[1:] &= line[:-1]
    empty[words.offsets[1:] - 1] = True
    return np.cumsum(line)[words.starts], np.cumsum(empty)[words.starts]


def holdings(words: Words, templates: Templates, wide: bool) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (block, rank) of the template words in lines or paragraphs, sorted."""
    block = block_numbers(words)[int(wide)]
    rank = templates.ranks(words)
    known = rank >= 0
    n = max(1, len(templates.vocabulary))
    pair = np.unique(block[known] * n + rank[known])
    return pair // n, pair % n


def matches(words: Words, templates: Templates) -> list[tuple[int, int, float]]:
    """(text, template, containment) of every block that meets the threshold."""
    out = []
    for wide in (False, True):
        block, rank = holdings(words, templates, wide)
        if not len(block):
            continue
        number = block_numbers(words)[int(wide)]
        lead = np.flatnonzero(np.diff(block, prepend=-1))
        stop = np.append(lead[1:], len(block))
        group = np.repeat(np.arange(len(lead)), stop - lead)
        found: dict[int, dict[int, float]] = {}
        seen = set()
        for at in np.flatnonzero(templates.in_prefix[rank]).tolist():
            g = int(group[at])
            own = rank[lead[g] : stop[g]]
            for k, place in templates.prefix[int(rank[at])]:
                if templates.wide[k] != wide or (g, k) in seen:
                    continue
                seen.add((g, k))
                need, size = templates.needs[k], int(templates.sizes[k])
                # length, then position: words left on both sides from here on, this one included
                if len(own) < need or min(size - place, int(stop[g]) - at) < need:
                    continue
                overlap = int(np.isin(templates.members[k], own, assume_unique=True).sum())
                if overlap >= need:
                    found.setdefault(g, {})[k] = overlap / size
        for g, own in found.items():
            text = int(np.searchsorted(words.first, np.searchsorted(number, block[lead[g]]), "right")) - 1
            out.extend((text, k, share) for k, share in own.items() if not templates.inside[k] & set(own))
    return out


def phrase_places(words: Words, phrases=tuple(BASE)) -> list[tuple[int, int, str]]:
    """(text, word within it, phrase) of every place of the phrases."""
    out, hashes = [], words.hashes()
    for phrase in phrases:
        own = Words([phrase])
        n = len(own.starts)
        if len(hashes) < n:
            continue
        hit = np.ones(len(hashes) - n + 1, bool)
        for k, h in enumerate(own.hashes()):
            hit &= hashes[k : len(hashes) - n + 1 + k] == h
        at = np.flatnonzero(hit)
        text = np.searchsorted(words.first, at, "right") - 1
        for i, t in zip(at.tolist(), text.tolist(), strict=True):
            if i + n <= words.first[t + 1] and b" ".join(words.word(j) for j in range(i, i + n)) == phrase.encode():
                out.append((t, i - int(words.first[t]), phrase))
    return out


def block_counts(docs: DataFrame, templates: Templates) -> dict[int, int]:
    """How many lines of the corpus hold each template word: at most one row for each word of the templates reaches the driver."""

    def run(batches):
        total = np.zeros(len(templates.vocabulary), np.int64)
        for piece in pieces(batches):
            total += np.bincount(holdings(Words(texts_of(piece)), templates, False)[1], minlength=len(total))
        yield pa.RecordBatch.from_arrays([pa.array(templates.vocabulary.view(np.int64)), pa.array(total[templates.rank])], ["word", "n"])

    counted = docs.select("text").mapInArrow(freed(run), "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return {r["word"]: r["n"] for r in counted.collect()}


SCANNED = "doc_id long, n_words long, places array<struct<word:long,phrase:string>>, found array<struct<label:string,template:int,containment:double>>"


def scan_licenses(docs: DataFrame, templates=TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """Per document: word count, places of the base phrases, and the templates its blocks contain."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ordered = Templates(templates, threshold, block_counts(docs, Templates(templates, threshold)))
    schema = pa.schema(
        [("doc_id", pa.int64()), ("n_words", pa.int64()), ("places", pa.list_(pa.struct([("word", pa.int64()), ("phrase", pa.string())]))), ("found", pa.list_(pa.struct([("label", pa.string()), ("template", pa.int32()), ("containment", pa.float64())])))]
    )

    def run(batches):
        for piece in pieces(batches):
            words = Words(texts_of(piece))
            places = [[] for _ in range(piece.num_rows)]
            found = [[] for _ in range(piece.num_rows)]
            for text, word, phrase in sorted(phrase_places(words)):
                places[text].append({"word": word, "phrase": phrase})
            for text, k, share in sorted(matches(words, ordered)):
                found[text].append({"label": ordered.labels[k], "template": k, "containment": share})
            yield columns(schema, {"doc_id": piece.column("doc_id").to_pylist(), "n_words": words.counts, "places": places, "found": found})

    return docs.mapInArrow(freed(run), SCANNED)


def digest(scanned: DataFrame) -> DataFrame:
    """The columns of the contract; the score is 1 where a base phrase stands, else the largest containment."""
    name = F.create_map(*[F.lit(x) for kv in BASE.items() for x in kv])
    base = F.transform("places", lambda p: F.element_at(name, p["phrase"]))
    word = F.transform("places", lambda p: p["word"])
    both = F.concat(base, F.transform("found", lambda f: f["label"]))
    joined = lambda x: F.array_join(F.array_sort(F.array_distinct(x)), ",")
    return scanned.select(
        "doc_id",
        "n_words",
        F.size("places").cast("long").alias("n_base"),
        F.array_min(word).alias("first_word"),
        F.array_max(word).alias("last_word"),
        joined(base).alias("base_labels"),
        joined(both).alias("labels"),
        F.when(F.size("places") > 0, F.lit(1.0)).otherwise(F.coalesce(F.array_max(F.transform("found", lambda f: f["containment"])), F.lit(0.0))).alias("score"),
        F.size("found").cast("long").alias("n_template_blocks"),
    )


def op2_license_scan(spark, sf_dir: str) -> DataFrame:
    return digest(scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet")))
