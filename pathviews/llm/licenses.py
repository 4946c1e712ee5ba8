"""Licence scans: sparse TF-IDF cosine of headers and licence files to templates, inherited from the nearest directory.

Every file's passages that speak of licensing (its headers: short lines, and windows of words that run over line ends), and
the whole of a licence file, become sparse TF-IDF vectors over word unigrams and pairs and are compared with a few dozen
template vectors; the best cosine above a threshold is the file's own licence. Document frequencies are counted over the
header lines of all files. A file without one inherits that of the nearest ancestor directory that holds a licence file: the
file's path is exploded into its ancestors, joined with the directories by path, and the deepest match wins.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.llm.common import documents, extended

THRESHOLD = 0.35
#: Short public statements by which works name their licence, by identifier; the best statement counts.
TEMPLATES: dict[str, list[str]] = {
    "Apache-2.0": ["Licensed under the Apache License, Version 2.0", "you may not use this file except in compliance with the License. You may obtain a copy of the License at apache.org"],
    "MIT": ["Released under the MIT License", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software"],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License version 3"],
    "GPL-2.0": ["This work is licensed under the GNU General Public License, version 2", "under the terms of the GNU General Public License version 2"],
    "LGPL-3.0": ["This library is licensed under the GNU Lesser General Public License, version 3"],
    "AGPL-3.0": ["This work is licensed under the GNU Affero General Public License, version 3"],
    "CC-BY-4.0": ["Licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0", "Creative Commons Attribution-ShareAlike 4.0 International License"],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0", "Creative Commons Attribution-NonCommercial 4.0 International License"],
    "BSD-3-Clause": ["BSD 3-Clause License", "Redistribution and use in source and binary forms, with or without modification, are permitted"],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"],
    "Unlicense": ["The Unlicense", "This is free and unencumbered software released into the public domain"],
}
#: Lines with one of these stems are headers.
STEMS = ("licens", "licenc", "copyright", "spdx", "public domain", "creative commons", "permission is hereby", "redistribut")
LICENCE_FILE = r"(?i)(^|/)(licen[sc]e|copying|notice)([.-][a-z0-9]+)?(\.[a-z]+)?$"
#: A line up to so many words is a header by itself; windows of (words before, words after) a stem's word are others.
LINE_WORDS = 40
WINDOWS = ((4, 1), (4, 4), (8, 16), (16, 40))
_STEM = re.compile("|".join(STEMS), re.I)
_WORD = re.compile(r"\S+")


def terms(text: str) -> list[str]:
    """Words and neighbouring word pairs, lower case, ASCII letters and digits only."""
    words = re.findall(r"[a-z0-9]+", text.lower())
    return words + [f"{a} {b}" for a, b in zip(words, words[1:], strict=False)]


class Scorer:
    """Sparse TF-IDF vectors of the templates' statements, and the cosine of a header to the best of them.

    A term's frequency is over the header lines of all files (``spread``, of ``lines`` in number) and the templates'
    statements; a term that no template has weighs as one that a single header has.
    """

    def __init__(self, templates: dict[str, list[str]], spread: dict[str, int] | None = None, lines: int = 0):
        bags = [(name, Counter(terms(s))) for name, statements in sorted(templates.items()) for s in statements]
        own = Counter(t for _, bag in bags for t in bag)
        every = len(bags) + lines
        self.idf = {t: math.log((1 + every) / (1 + n + (spread or {}).get(t, 0))) + 1 for t, n in own.items()}
        self.unknown = math.log((1 + every) / 2) + 1
        self.postings: dict[str, list[tuple[int, float]]] = {}
        self.names = [name for name, _ in bags]
        for i, (_, bag) in enumerate(bags):
            norm = math.sqrt(sum((n * self.idf[t]) ** 2 for t, n in bag.items()))
            for t, n in bag.items():
                self.postings.setdefault(t, []).append((i, n * self.idf[t] / norm))

    def best(self, header: str) -> tuple[str | None, float]:
        """(identifier, cosine); ties fall to the first identifier alphabetically."""
        bag = Counter(terms(header))
        norm = math.sqrt(sum((n * self.idf.get(t, self.unknown)) ** 2 for t, n in bag.items()))
        dots: dict[int, float] = {}
        for t, n in bag.items():
            for i, w in self.postings.get(t, ()):
                dots[i] = dots.get(i, 0.0) + n * self.idf[t] * w
        if not dots:
            return None, 0.0
        i = min(dots, key=lambda i: (-round(dots[i], 9), i))
        return self.names[i], round(dots[i] / norm, 9)


def speaks(text: str) -> bool:
    """Whether a text has any stem; plain searches, as most texts have none."""
    low = text.lower()
    return any(s in low for s in STEMS)


def header_lines(text: str) -> list[str]:
    """The lines that speak of licensing."""
    return [line for line in text.split("\n") if _STEM.search(line)] if speaks(text) else []


def headers(text: str) -> list[str]:
    """What a text is scored by: its short header lines, and the windows around each word with a stem, over line ends."""
    if not speaks(text):
        return []
    found = [line for line in header_lines(text) if len(line.split()) <= LINE_WORDS]
    words = [m.span() for m in _WORD.finditer(text)]
    starts = [a for a, _ in words]
    last = -1
    for m in _STEM.finditer(text):
        at = bisect_right(starts, m.start()) - 1
        if at == last:  # a stem of two words may begin in a word that has been looked at
            continue
        last = at
        for before, after in WINDOWS:
            found.append(text[words[max(0, at - before)][0] : words[min(len(words), at + after) - 1][1]])
    return list(dict.fromkeys(found))


def header_frequencies(files: DataFrame, text: str = "text", templates: dict[str, list[str]] | None = None) -> tuple[dict[str, int], int]:
    """In how many header lines of all files each of the templates' terms stands, and the number of those lines.

    Counted by task, then summed: as many rows as the templates have terms, a few hundred, reach the driver.
    """
    known = sorted({t for statements in (templates or TEMPLATES).values() for s in statements for t in terms(s)})

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter[str] = Counter()
        own = set(known)
        for batch in batches:
            for t in batch.column(0):
                for line in header_lines(t.as_py() or ""):
                    counts.update(own.intersection(terms(line)))
                    counts[""] += 1
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["term", "n"])

    rows = files.select(text).mapInArrow(work, "term string, n long").groupBy("term").agg(F.sum("n").alias("n")).collect()
    spread = {r["term"]: r["n"] for r in rows}
    return spread, spread.pop("", 0)


def scanned(files: DataFrame, path: str = "path", text: str = "text", templates: dict[str, list[str]] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """``files`` without the text, with ``own_licence``, ``similarity`` and ``is_licence_file``.

    Each header of a file is scored by itself and the best counts; a licence file is scored as a whole as well. Null and
    empty texts have no licence. Whole texts are read, once for the frequencies and once for the scores, with no shuffle
    of texts. Repeated rows are repeated.
    """
    kept = [c for c in files.columns if c != text]
    schema = extended(files.select(*kept), "is_licence_file boolean, own_licence string, similarity double")
    scorer = Scorer(templates or TEMPLATES, *header_frequencies(files, text, templates))
    names = re.compile(LICENCE_FILE)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flags, own, scores = [], [], []
            for p, t in zip(batch.column(path), batch.column(text), strict=True):
                body = t.as_py() or ""
                whole = bool(names.search(p.as_py() or ""))
                candidates = headers(body) + ([body] if whole else [])
                found = max((scorer.best(c) for c in candidates), key=lambda x: x[1], default=(None, 0.0))
                flags.append(whole)
                own.append(found[0] if found[1] >= threshold else None)
                scores.append(found[1])
            columns = [*(batch.column(c) for c in kept), pa.array(flags, pa.bool_()), pa.array(own, pa.string()), pa.array(scores, pa.float64())]
            yield pa.RecordBatch.from_arrays(columns, names=schema.fieldNames())

    return files.mapInArrow(work, schema)


def directory(path: Column) -> Column:
    return F.regexp_replace(path, r"/?[^/]*$", "")


def inherited(files: DataFrame, path: str = "path") -> DataFrame:
    """Adds ``licence`` and ``from_directory``: a file's own licence, or that of the nearest ancestor directory's licence file.

    Ancestors are found by one join on the directory path, after distinct directories are formed, so a directory with a
    third of all files is one row in it. Several licence files in one directory: the first name alphabetically. A null
    path has no ancestors.
    """
    here = files.withColumn("_dir", directory(F.col(path)))
    holds = here.where("is_licence_file and own_licence is not null").groupBy("_dir").agg(F.min("own_licence").alias("_licence")).withColumnRenamed("_dir", "_at")
    dirs = here.where("own_licence is null and _dir is not null").select("_dir").distinct()
    parts = F.split("_dir", "/")
    chain = F.transform(F.sequence(F.lit(0), F.size(parts)), lambda i: F.array_join(F.slice(parts, 1, i), "/"))
    up = dirs.select("_dir", F.explode(F.array_distinct(chain)).alias("_at"))
    nearest = up.join(holds, "_at").groupBy("_dir").agg(F.max_by(F.struct("_at", "_licence"), F.length("_at")).alias("_near"))
    out = here.join(nearest, "_dir", "left")  # a hot directory's rows are on the side that adaptive execution splits
    given = F.col("own_licence").isNotNull()
    kept = files.columns
    return out.select(*kept, F.coalesce("own_licence", "_near._licence").alias("licence"), F.when(~given, F.col("_near._at")).alias("from_directory"))


def as_files(docs: DataFrame) -> DataFrame:
    """Documents as files of a tree: source / thousands / hundreds / name.

    A document with a line that names a licence stands for a licence file, LICENSE-<id>, of one of the three directories
    above it, by its id; the others are named by their id and may inherit from it.
    """
    low = F.lower("text")
    named = F.coalesce(low.contains("licensed under") | low.contains("released under the") | low.contains("spdx-license"), F.lit(False))
    one = F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))
    parts = [F.coalesce("source", F.lit("unknown")), F.coalesce(F.expr("doc_id div 1000").cast("string"), F.lit("none")), F.coalesce(F.expr("doc_id div 100").cast("string"), F.lit("none"))]
    depth = F.coalesce(F.pmod(F.col("doc_id"), F.lit(3)), F.lit(0)).cast("int")
    licence = F.concat_ws("/", F.slice(F.array(*parts), F.lit(1), depth + 1), F.concat(F.lit("LICENSE-"), one))
    return docs.select("doc_id", F.when(named, licence).otherwise(F.concat_ws("/", *parts, F.concat(one, F.lit(".txt")))).alias("path"), "text")


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = inherited(scanned(as_files(documents(spark, sf_dir, "doc_id", "source", "text"))))
    return found.select("doc_id", "path", "is_licence_file", "own_licence", F.round("similarity", 6).alias("similarity"), "licence", "from_directory")

