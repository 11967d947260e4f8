"""Licence scan: TF-IDF cosine to notice templates, and inheritance from the nearest directory that has a licence.

Every line of a file, every stretch of lines that may hold a wrapped notice, and the file as a whole are compared with short
notices as sparse TF-IDF vectors; the whole file is also compared with whole licence texts. Inverse document
frequencies come from all lines of the corpus, for the terms of the templates; a term outside them weighs like one that a
single line holds. A file whose whole text is a notice or a licence is its directory's licence file; files without a notice of their own take
the licence of the nearest directory above them that has one.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from math import log, sqrt
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import FOLD, materialize, table, text_slices

#: Cosine that a line or text must reach.
LEAST_COSINE = 0.6
#: Notices of up to so many words may be wrapped over lines; longer ones are licence texts, and are compared with lines and whole files.
WRAPPED = 100
#: Notices by SPDX name; fixed values that users can replace.
NOTICES = {
    "Apache-2.0": ["Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.", "SPDX-License-Identifier: Apache-2.0"],
    "MIT": ["Released under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files.", "SPDX-License-Identifier: MIT"],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License.", "SPDX-License-Identifier: GPL-3.0-or-later"],
    "LGPL-2.1": ["Licensed under the GNU Lesser General Public License, version 2.1.", "SPDX-License-Identifier: LGPL-2.1-or-later"],
    "BSD-3-Clause": ["Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.", "SPDX-License-Identifier: BSD-3-Clause"],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "SPDX-License-Identifier: MPL-2.0"],
    "CC-BY-4.0": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "CC0-1.0": ["To the extent possible under law, the author has waived all copyright and related rights to this work.", "SPDX-License-Identifier: CC0-1.0"],
    "Proprietary": ["All rights reserved."],
}
#: Whole licence texts by SPDX name, a file each; read by the driver.
TEXTS = {p.stem: [p.read_text(encoding="utf-8")] for p in sorted((Path(__file__).parent / "licence_texts").glob("*.txt"))}


def terms_of(text: str) -> list[bytes]:
    return text.encode().translate(FOLD).split()


@dataclass
class NoticeVectors:
    """Unit vectors of the notices, and the weights that make vectors of lines."""

    idf: dict[bytes, float]
    rare: float
    notices: list[tuple[str, dict[bytes, float]]]
    longest: int = 0  # words of the longest notice that may be wrapped

    @classmethod
    def of(cls, notices: dict[str, list[str]], lines: int, frequency: dict[bytes, int]) -> NoticeVectors:
        rare = log((lines + 1) / 2) + 1
        bags = [(name, Counter(terms_of(t))) for name, texts in sorted(notices.items()) for t in texts]
        idf = {t: log((lines + 1) / (frequency.get(t, 0) + 1)) + 1 for _, bag in bags for t in bag}
        out = cls(idf, rare, [], max((n for _, bag in bags if (n := bag.total()) <= WRAPPED), default=0))
        for name, bag in bags:
            v = {t: n * idf[t] for t, n in bag.items()}
            norm = sqrt(sum(x * x for x in v.values()))
            out.notices.append((name, {t: x / norm for t, x in v.items()}))
        return out

    def best(self, terms: list[bytes], least: float) -> tuple[float, str] | None:
        """The nearest notice (ties to the first name) at a cosine of ``least`` or more. Terms that no notice has only lengthen the vector."""
        known = [t for t in terms if t in self.idf]
        if not known:
            return None
        bag = {t: n * self.idf[t] for t, n in Counter(known).items()}
        inside = sum(x * x for x in bag.values())
        floor = inside + (len(terms) - len(known)) * self.rare**2  # at least so long
        if inside < least * least * floor:
            return None
        others = Counter(t for t in terms if t not in self.idf) if len(known) < len(terms) else {}
        norm = sqrt(inside + sum((n * self.rare) ** 2 for n in others.values()))
        scores = [(sum(x * bag.get(t, 0.0) for t, x in v.items()) / norm, name) for name, v in self.notices]
        score, name = max(scores, key=lambda s: s[0])
        return (min(1.0, score), name) if score >= least else None


    def may_begin(self, terms: list[bytes], least: float) -> bool:
        """Has a line enough of the notices' terms to be part of a stretch that reaches a cosine of ``least``?"""
        inside = sum(self.idf[t] ** 2 for t in terms if t in self.idf)
        return inside >= least * least * (inside + sum(t not in self.idf for t in terms) * self.rare**2)

    def best_stretch(self, lines: list[list[bytes]], least: float) -> tuple[float, str] | None:
        """The nearest notice of any stretch of lines, as ``best``; a higher cosine first, then the first name.

        A stretch begins at a line of notices' terms and grows while its lines are so, up to half as many words again as the
        longest notice has: more words than that are no part of it.
        """
        found, seen = None, {}
        fits = [bool(line) and self.may_begin(line, least) for line in lines]
        for i, line in enumerate(lines):
            held: list[bytes] = []
            for j in range(i, len(lines)):
                if not fits[j] or (j > i and len(held) + len(lines[j]) > 1.5 * self.longest):
                    break
                held = held + lines[j]
                stretch = b" ".join(held)
                if stretch not in seen:
                    seen[stretch] = self.best(held, least)
                if (one := seen[stretch]) and (found is None or (-one[0], one[1]) < (-found[0], found[1])):
                    found = one
        return found


def line_statistics(files: DataFrame, notices: dict[str, list[str]]) -> tuple[int, dict[bytes, int]]:
    """Number of lines with words in all files, and how many of them hold each term of the notices (a row for each term reaches the driver)."""
    wanted = {t for texts in notices.values() for x in texts for t in terms_of(x)}

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lines, tally = 0, Counter()
        for batch in batches:
            for text in batch.column("text").to_pylist():
                for line in (text or "").encode().split(b"\n"):
                    words = line.translate(FOLD).split()
                    if words:
                        lines += 1
                        tally.update(wanted.intersection(words))
        yield pa.RecordBatch.from_arrays([pa.array([b"", *tally], pa.binary()), pa.array([lines, *tally.values()], pa.int64())], names=["term", "n"])

    found = {bytes(t): n for t, n in files.select("text").mapInArrow(count, "term binary, n long").groupBy("term").agg(F.sum("n")).collect()}
    return found.pop(b"", 0), found


def own_licences(files: DataFrame, vectors: NoticeVectors, least: float = LEAST_COSINE, texts: NoticeVectors | None = None) -> DataFrame:
    """``files`` without text and with own_licence, own_score (null without a notice) and licence_file (is the whole text one).

    A file that is one of the licence ``texts`` has that licence, whatever its lines are like; else its best line or stretch of
    lines rules, as notices can be wrapped, then the whole text as a notice.
    """
    kept = [f for f in files.schema.fields if f.name not in ("text", "own_licence", "own_score", "licence_file")]
    names = [f.name for f in kept]
    schema = T.StructType([*kept, T.StructField("own_licence", T.StringType()), T.StructField("own_score", T.DoubleType()), T.StructField("licence_file", T.BooleanType())])
    shared = files.sparkSession.sparkContext.broadcast((vectors, texts))  # a few thousand terms

    def look(text: str | None) -> tuple[str | None, float | None, bool]:
        notices, licences = shared.value
        lines = [line.translate(FOLD).split() for line in (text or "").encode().split(b"\n")]
        whole = [w for line in lines for w in line]
        best = notices.best_stretch(lines, least)
        licence = licences.best(whole, least) if licences else None
        notice = notices.best(whole, least)
        ruling = licence or best or notice
        return (ruling[1], ruling[0], bool(licence or notice)) if ruling else (None, None, False)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in text_slices(batch, "text"):
                part = batch.slice(i, j - i)
                licence, score, file = zip(*map(look, part.column("text").to_pylist()), strict=True)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(licence, pa.string()), pa.array(score, pa.float64()), pa.array(file, pa.bool_())], names=schema.names)

    return files.select(*names, "text").mapInArrow(run, schema)


def directory_of(path: Column) -> Column:
    """The path up to its last slash, without it; empty at the top."""
    return F.regexp_replace(path, "/?[^/]*$", "")


def with_inherited(files: DataFrame) -> DataFrame:
    """``files`` (path, own_licence, own_score, licence_file, ..) with licence and licence_from.

    licence_from is "own", the directory whose licence file rules ("/" for the top), or null with a null licence. Of several
    licence files in a directory the best score rules, then the first name. A null path inherits nothing. Ancestors are joined
    for distinct directories, not for files.
    """
    files = files.drop("licence", "licence_from").withColumn("__dir", directory_of(F.col("path")))
    ruling = (
        files.filter("licence_file and __dir is not null").groupBy("__dir").agg(F.min(F.struct(-F.col("own_score"), "own_licence")).alias("best"))
        .select(F.col("__dir").alias("__above"), F.col("best.own_licence").alias("__ruling"))
    )
    dirs = files.select("__dir").filter("__dir is not null").distinct()
    parts = F.filter(F.split("__dir", "/"), lambda p: p != "")
    above = dirs.withColumn("__parts", parts).select("__dir", F.explode(F.transform(F.sequence(F.lit(0), F.size("__parts")), lambda n: F.struct(n.alias("depth"), F.array_join(F.slice("__parts", 1, n), "/").alias("above")))).alias("x"))
    nearest = (
        above.select("__dir", "x.depth", F.col("x.above").alias("__above")).join(ruling, "__above").groupBy("__dir")
        .agg(F.max(F.struct("depth", "__above", "__ruling")).alias("best")).select("__dir", F.col("best.__above").alias("__from"), F.col("best.__ruling").alias("__ruling"))
    )
    joined = files.join(nearest, "__dir", "left")
    origin = F.when(F.col("own_licence").isNotNull(), F.lit("own")).otherwise(F.when(F.col("__from") == "", F.lit("/")).otherwise(F.col("__from")))
    return joined.withColumns({"licence": F.coalesce("own_licence", "__ruling"), "licence_from": origin}).drop("__dir", "__from", "__ruling")


def scan_licences(files: DataFrame, notices: dict[str, list[str]] | None = None, least: float = LEAST_COSINE, texts: dict[str, list[str]] | None = None) -> DataFrame:
    """Licences of ``files`` (path, text, ..): see ``own_licences`` and ``with_inherited``.

    Null and empty texts have no notice; repeated rows are files each; an empty table gives no rows; whole texts of any length
    are read line by line. ``texts`` are whole licence texts by name (``TEXTS``, or none where only ``notices`` are given).
    """
    texts = (TEXTS if notices is None else {}) if texts is None else texts
    notices = notices or NOTICES
    lines, frequency = line_statistics(files, {name: [*notices.get(name, []), *texts.get(name, [])] for name in {*notices, *texts}})
    own = own_licences(files, NoticeVectors.of(notices, lines, frequency), least, NoticeVectors.of(texts, lines, frequency) if texts else None)
    return with_inherited(materialize(own, "own-licences"))  # three joins read it; the texts are read once


def op1_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` as files: source, language and thousands of doc_id are their directories. A null source or language is left
    out of the path, a null doc_id makes the path null: such a file inherits nothing."""
    docs = table(spark, sf_dir, "documents")
    path = F.concat_ws("/", "source", "lang", F.expr("doc_id div 1000").cast("string"), F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))
    found = scan_licences(docs.select("doc_id", path.alias("path"), "text"))
    return found.select("doc_id", "path", "own_licence", "own_score", "licence_file", "licence", "licence_from")
