"""License scans in DataFrame functions alone: MinHash bands over overlapping windows, then exact containment.

A text's shingles are cut into windows of W = 8, 16, 32, ... shingles at steps of W / 2. A template of s
shingles is looked for in the smallest windows with s <= W / 2 + 1, so wherever it stands, one window holds
it whole. Of a window and a template of Jaccard similarity J, B bands of R minima collide with probability
1 - (1 - J ** R) ** B. A window with the share CONTAINMENT of a template's shingles has J of at least
0.8 s / (W + 0.2 s), which is over 0.19 for every length: with 32 bands of one minimum, the chance that a
window is found is over 0.998. What a band brings together is verified by the exact share of the template's
shingles in the window and half a window around it.

A window can only collide with a template in a band if it holds the template's own minimum of that band. So
bands are worked out for windows with such a shingle, and for no others: the same collisions at less work.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from seqshield.llm.common import text_or_empty

#: Words of a shingle, bands of one minimum each, shingles of the smallest window, and words of the shortest template.
SHINGLE, BANDS, SMALLEST, LEAST_WORDS = 3, 32, 8, 5
#: Least share of a template's shingles for a match.
CONTAINMENT = 0.8
#: Sentences and notices by which texts state their license, with its identifier; a parameter.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0",
    "Apache-2.0-notice": "you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "MIT": "Released under the MIT License",
    "MIT-text": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
    "MIT-full": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "GPL-2.0-or-later": "you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3",
    "GPL-3.0-or-later": "you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "LGPL-2.1-or-later": "you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    "AGPL-3.0-or-later": "you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License",
    "CC0-1.0": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "BSD-3-Clause-endorsement": "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0",
    "EPL-2.0": "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
    "Unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "Zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.",
    "BSL-1.0": "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license",
}


def words(text: Column) -> Column:
    """Lower-case words of letters and digits; every other ASCII character separates."""
    marks = "".join(chr(i) for i in range(1, 128) if not chr(i).isalnum() and chr(i) != " ")
    return F.split(F.trim(F.translate(F.lower(text), marks, " " * len(marks))), " +")


def shingles(w: Column) -> Column:
    """Hashes of the shingles of at least SHINGLE words, in order."""
    return F.transform(F.sequence(F.lit(0), F.size(w) - SHINGLE), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(SHINGLE)]))


def minima(hashes: Column) -> Column:
    """The least value of each of BANDS seeded hashes over a set of shingles."""
    return F.transform(F.sequence(F.lit(1), F.lit(BANDS)), lambda seed: F.array_min(F.transform(hashes, lambda h: F.xxhash64(h, seed))))


def keys(width: Column, hashes: Column) -> Column:
    """Band keys of a window: its width, the band and the minimum."""
    return F.transform(minima(hashes), lambda least, band: F.xxhash64(width, band, least))


def templates(spark: SparkSession, texts: dict[str, str] | None = None) -> DataFrame:
    """(license, theirs, width, least): shingles, width of the windows, and the shingle of each band's minimum; as small as `texts`."""
    rows = spark.createDataFrame(list((TEMPLATES if texts is None else texts).items()), "license string, body string").withColumn("w", words(F.col("body")))
    short = F.raise_error(F.concat(F.lit(f"a template needs {LEAST_WORDS} words: "), "license"))
    known = rows.select("license", F.array_distinct(shingles(F.when(F.size("w") < LEAST_WORDS, short).otherwise(F.col("w")))).alias("theirs"))
    width = F.pow(F.lit(2.0), F.greatest(F.ceil(F.log2(F.greatest(F.size("theirs") - 1, F.lit(1)) * 2)), F.lit(SMALLEST.bit_length() - 1))).cast("int")
    own = lambda seed: F.array_min(F.transform("theirs", lambda h: F.struct(F.xxhash64(h, seed).alias("v"), h.alias("h"))))["h"]
    return known.withColumn("width", width).withColumn("least", F.transform(F.sequence(F.lit(1), F.lit(BANDS)), own))


def scan(docs: DataFrame, texts: dict[str, str] | None = None, containment: float = CONTAINMENT) -> DataFrame:
    """(doc_id, license, n_matches, first_word, containment) of every document and license found in it.

    n_matches counts the windows that match, first_word is the word at which the template's first shingle
    stands in the first of them, containment the largest share of the template's shingles. Null and empty
    texts, and those of fewer words than a shingle, match nothing; templates of fewer than LEAST_WORDS words
    raise an error. Repeated rows of one id count together, as do rows without an id; other columns are
    ignored; an empty table gives none; whole texts are scanned.
    """
    table_ = templates(docs.sparkSession, texts)
    known = table_.collect()  # as many rows as templates
    wanted, widths = sorted({h for r in known for h in r.least}), sorted({r.width for r in known})
    # explode() of one array keeps the optimizer from writing an array into each use of it, and so from splitting a text once a word
    split = docs.select("doc_id", F.explode(F.array(words(text_or_empty()))).alias("w")).where(F.size("w") >= SHINGLE)
    hashed = split.select("doc_id", F.explode(F.array(shingles(F.col("w")))).alias("hs"))
    hits = F.filter(F.transform("hs", lambda h, i: F.when(h.isin(wanted), i)), lambda i: i.isNotNull())
    hit = hashed.select("doc_id", "hs", F.explode(F.array(hits)).alias("hits")).where(F.size("hits") > 0)

    def windows(width: int) -> Column:
        """The windows of a width that hold a hit: numbers at // step and the one before."""
        step = width // 2
        number = F.array_distinct(F.flatten(F.transform("hits", lambda i: F.array((i / step).cast("int"), F.greatest((i / step).cast("int") - 1, F.lit(0))))))
        around = lambda n: F.greatest(n * step - step, F.lit(0))
        return F.transform(number, lambda n: F.struct(F.lit(width).alias("width"), around(n).alias("from"), F.slice("hs", n * step + 1, F.lit(width)).alias("own"), F.slice("hs", around(n) + 1, F.lit(2 * width)).alias("wide")))

    placed = hit.select("doc_id", F.explode(F.concat(*map(windows, widths))).alias("x")).select("doc_id", "x.*")
    bands = F.broadcast(table_.select("license", "theirs", F.explode(keys(F.col("width"), F.col("theirs"))).alias("band")))
    met = placed.select("doc_id", "from", "wide", F.explode(keys(F.col("width"), F.col("own"))).alias("band")).join(bands, "band")
    both = F.array_intersect("wide", "theirs")
    sure = met.select("doc_id", "license", "from", "wide", both.alias("both"), (F.size(both) / F.size("theirs")).alias("share")).where(F.col("share") >= containment)
    first = F.col("from") + F.array_min(F.transform("both", lambda h: F.array_position("wide", h))) - 1
    once = sure.select("doc_id", "license", "from", first.alias("first"), "share").distinct()
    return once.groupBy("doc_id", "license").agg(F.count("*").alias("n_matches"), F.min("first").cast("long").alias("first_word"), F.max("share").alias("containment"))
