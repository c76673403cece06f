"""License scans: MinHash bands over text windows, then exact shingle containment.

A template is a license notice, cut to its set of five-word shingles (a notice of fewer
words is one shingle).  Texts are cut into overlapping windows for each length n of
notices: of n + n/2 words, every n/2 words, so some window holds any notice whole.
Windows and templates get ``BANDS`` MinHash bands of ``ROWS`` row; an equal band retrieves
the template, and the window must then contain ``CONTAINMENT`` of its shingles.  A window
that does has a similarity of at least 0.27 to the template, whatever their lengths, and
so shares none of 48 bands with a chance below 4 in 10 million.

Before any of this, texts and windows that lack all of the templates' gate words are left
out: a template's gate words touch more of its shingles than a match may lack, so a text
without them cannot match.  This drops no match.  Only built-in functions are used.

Defined results: a null or empty text has no match; a notice found in several windows
counts once, with its largest containment; repeated rows each give a row; an empty table
gives none; an empty list of notices matches nothing.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, functions as F, types as T

from ..functions.runtime import cut_table

SHINGLE = 5
CONTAINMENT = 0.8
BANDS, ROWS = 48, 1

#: Public license notices.
TEMPLATES = {
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
    "MIT-line": "Released under the MIT License.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at",
    "Apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "GPL-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "GPL-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "BSD": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "CC-BY-NC-4.0-line": "Licensed under CC BY-NC 4.0.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "CC-BY-4.0-line": "Licensed under CC BY 4.0.",
    "CC-BY-SA-4.0-line": "Licensed under CC BY-SA 4.0.",
    "LGPL": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    "AGPL-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "GPL-2.0": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "Unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at",
}


def words_of(text: str) -> list[str]:
    import re

    return re.findall(r"[a-z0-9]+", text.lower())


@dataclass(frozen=True)
class Template:
    name: str
    words: tuple[str, ...]

    @property
    def shingle(self) -> int:
        return min(SHINGLE, len(self.words))

    @property
    def shingles(self) -> list[str]:
        k = self.shingle
        return sorted({" ".join(self.words[i : i + k]) for i in range(len(self.words) - k + 1)})

    @property
    def needed(self) -> int:
        """Shingles that a match must contain."""
        return -(-len(self.shingles) * 8 // 10)

    @property
    def gate(self) -> list[str]:
        """Words of which a match must hold one: they touch more shingles than it may lack."""
        left, chosen = set(self.shingles), []
        slack = len(left) - self.needed
        for w in sorted(set(self.words), key=lambda w: (-len(w), w)):
            touched = {s for s in left if w in s.split()}
            if touched:
                chosen.append(w)
                left -= touched
            if len(self.shingles) - len(left) > slack:
                return chosen
        return chosen


def templates(given: dict[str, str]) -> list[Template]:
    return [Template(n, tuple(words_of(t))) for n, t in sorted(given.items()) if words_of(t)]


def _tokens(text: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), "[^a-z0-9]+"), lambda w: w != "")


def _windows(starts: Column, size: int, gate: Column, least: int) -> Column:
    """Windows of ``words`` that hold a gate word."""
    return F.filter(F.transform(starts, lambda i: F.slice("words", i, size)), lambda w: F.arrays_overlap(w, gate) & (F.size(w) >= least))


def _shingles(words: Column, k: int) -> Column:
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.size(words) - F.lit(k - 1)), lambda i: F.array_join(F.slice(words, i, k), " ")))


def _bands(shingles: Column) -> Column:
    """Hashes of the bands: of each, its number and the minima of its rows under their own mixing."""
    hashes = F.transform(shingles, lambda s: F.xxhash64(s))
    numbers = F.array(*[F.lit(b) for b in range(BANDS)])
    minimum = lambda hs, b, r: F.array_min(F.transform(hs, lambda h: F.xxhash64(h, b * ROWS + r)))
    # The one-element array binds the hashes, so that they are made once.
    return F.get(F.transform(F.array(hashes), lambda hs: F.transform(numbers, lambda b: F.xxhash64(b, *[minimum(hs, b, F.lit(r)) for r in range(ROWS)]))), F.lit(0))


def scan_licenses(docs: DataFrame, given: dict[str, str] | None = None, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each document row: doc_id, licenses (sorted names), containments (shares of shingles, in that order)."""
    known = templates(TEMPLATES if given is None else given)
    spark = docs.sparkSession
    lowered = F.lower(F.coalesce(F.col(text), F.lit("")))
    gated = reduce(or_, [F.contains(lowered, F.lit(w)) for w in sorted({w for t in known for w in t.gate})], F.lit(False))
    # Rows are told apart by id and text, so that repeated ids do no harm.
    source = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(F.col(text)).alias("h"), F.col(text).alias("text"))
    # Kept as a table, since each length of notices reads it.
    tokens = cut_table(source.where(gated).select("doc_id", "h", _tokens(F.col("text")).alias("words")), "gated")

    found = spark.createDataFrame([], T.StructType([tokens.schema["doc_id"], tokens.schema["h"], T.StructField("name", T.StringType()), T.StructField("share", T.DoubleType())]))
    for n, k in sorted({(len(t.words), t.shingle) for t in known}):
        own = [t for t in known if (len(t.words), t.shingle) == (n, k)]
        step = max(1, n // 2)
        gate = F.array(*[F.lit(w) for w in sorted({w for t in own for w in t.gate})])
        starts = F.sequence(F.lit(1), F.greatest(F.size("words") - F.lit(n), F.lit(0)) + 1 + F.lit(step - 1), F.lit(step))
        windows = tokens.where(F.arrays_overlap("words", gate)).select("doc_id", "h", F.explode(_windows(starts, n + step, gate, k)).alias("w"))
        shingled = windows.select("doc_id", "h", _shingles(F.col("w"), k).alias("shingles")).distinct()
        rows = spark.createDataFrame([(t.name, t.shingles, t.needed) for t in own], "name string, of array<string>, needed int")
        targets = rows.select("name", "of", "needed", F.explode(_bands(F.col("of"))).alias("band")).distinct()
        probes = shingled.select("doc_id", "h", "shingles", F.explode(_bands(F.col("shingles"))).alias("band"))
        met = probes.join(F.broadcast(targets), "band").drop("band").distinct()  # targets: a fixed list of notices
        shared = F.size(F.array_intersect("shingles", "of"))
        hits = met.where(shared >= F.col("needed")).select("doc_id", "h", "name", (shared / F.size("of")).alias("share"))
        found = found.unionByName(hits)
    best = found.groupBy("doc_id", "h", "name").agg(F.max("share").alias("share"))
    per_text = best.groupBy("doc_id", "h").agg(F.array_sort(F.collect_list(F.struct("name", "share"))).alias("m")).toDF("id_", "h_", "m")
    empty = F.expr("cast(array() as array<struct<name:string,share:double>>)")
    met = source.select("doc_id", "h").join(per_text, F.expr("doc_id <=> id_ AND h <=> h_"), "left").withColumn("m", F.coalesce("m", empty))
    return met.select("doc_id", F.transform("m", lambda x: x["name"]).alias("licenses"), F.transform("m", lambda x: x["share"]).alias("containments"))
