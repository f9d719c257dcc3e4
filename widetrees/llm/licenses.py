"""License scan by diagonal voting, in DataFrame operations only.

Every pair of neighbouring words of every text is hashed and joined with the
pairs of a fixed set of templates (a broadcast table whose size is known when
the query is written).  A hit at word ``pos`` of pair ``t`` of a template votes
for the diagonal ``pos - t``, the word at which the template would start.
Neighbouring diagonals (a word lost or added) merge into one span; a span is
verified in reading order: read from left to right, a pair counts only where it
comes later in the template than every pair before it, and the pairs that count
must be a large enough share of the template's.  Pairs of two function words do
not vote.

A place of a base phrase is a diagonal on which all its pairs hit: overlapping
pairs that all agree spell the whole phrase.

Edge cases: null and empty texts have no words and no labels; rows repeated as a
whole each get the same result; texts with the same id and different words are
told apart by their hash; pairs that start at the same word count in template
order; labels found by several templates are listed once; no rows give none;
columns other than doc_id and text are ignored, whatever their names.
Lower-casing may touch letters beyond A-Z, which changes neither the number of
words nor any match, because no template holds a letter that such a letter folds to.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Base phrases and their labels (fixed values).
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}

#: Longer or other wordings and their labels (public license texts).
TEMPLATES = {
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license": "mpl",
    "eclipse public license": "epl",
    "cc by nc": "cc-by-nc",
    "cc by sa": "cc-by-sa",
    "cc by nd": "cc-by-nd",
    "creative commons attribution": "cc-by",
    "bsd license": "bsd",
    "public domain dedication": "public-domain",
    "all rights reserved": "proprietary",
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit",
    "redistribution and use in source and binary forms with or without modification are permitted provided that": "bsd",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted": "isc",
    "free software you can redistribute it and or modify it under the terms of the gnu general public license": "gpl",
    "you may not use this file except in compliance with the license": "apache",
    "this source code form is subject to the terms of the mozilla public license": "mpl",
    "this is free and unencumbered software released into the public domain": "unlicense",
    # Whole licenses.
    """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"),
    to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
    copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and
    this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND,
    EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE
    AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN
    CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""": "mit",
    """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions
    of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the
    above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS
    SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES
    OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT,
    INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR
    PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR
    OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.""": "bsd",
    """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and
    this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL
    IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES
    WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH
    THE USE OR PERFORMANCE OF THIS SOFTWARE.""": "isc",
    """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this
    software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject
    to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this
    software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as
    such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.""": "zlib",
    """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License
    at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an
    "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations
    under the License.""": "apache",
    """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation,
    either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without
    even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.""": "gpl",
}

#: Pairs of two of these do not vote (fixed values).
FUNCTION_WORDS = "a an and any are as by for in is it of on or the that this to with without you".split()

WORD_BREAK = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), WORD_BREAK), "")


def _template_pairs(spark) -> DataFrame:
    rows, few = [], set(FUNCTION_WORDS)
    phrases = [*((p, label, True) for p, label in PHRASES.items()), *((p, label, False) for p, label in TEMPLATES.items())]
    for tid, (phrase, label, base) in enumerate(phrases):
        w = [x for x in re.split(WORD_BREAK, phrase.lower()) if x]
        voting = [(t, a, b) for t, (a, b) in enumerate(zip(w, w[1:])) if base or not (a in few and b in few)]
        rows += [(tid, label, base, len(voting), t, a, b) for t, a, b in voting]
    table = spark.createDataFrame(rows, "tid int, label string, base boolean, need int, t int, a string, b string")
    return table.withColumn("h", F.xxhash64("a", "b"))


def diagonal_hits(docs: DataFrame) -> DataFrame:
    """(rid, tid, label, base, need, t, diagonal) without repeats; rid stands for id and text."""
    rid = F.xxhash64("doc_id", "text").alias("rid")
    w = docs.select(rid, words(F.col("text")).alias("w")).withColumn("m", F.greatest(F.size("w") - 1, F.lit(0)))
    pairs = w.select("rid", F.posexplode(F.arrays_zip(F.slice("w", F.lit(1), F.col("m")).alias("a"), F.slice("w", F.lit(2), F.col("m")).alias("b"))).alias("pos", "p"))
    pairs = pairs.select("rid", "pos", F.col("p.a").alias("wa"), F.col("p.b").alias("wb"))
    table = F.broadcast(_template_pairs(docs.sparkSession))
    hits = pairs.join(table, F.xxhash64("wa", "wb") == table.h).where("wa = a and wb = b")
    return hits.select("rid", "tid", "label", "base", "need", "t", "pos", (F.col("pos") - F.col("t")).alias("diagonal")).distinct()


def islands(docs: DataFrame, near: int = 2) -> DataFrame:
    """Spans to be judged: (rid, tid, label, base, need, island, start, end, in_order, places, first, last).

    One exchange by text and template: neighbouring diagonals, reading order and
    whole diagonals are windows inside it.
    """
    by = W.partitionBy("rid", "tid").orderBy("diagonal", "t")
    fresh = F.when(F.col("diagonal") - F.lag("diagonal").over(by) <= near, 0).otherwise(1)
    hits = diagonal_hits(docs).withColumn("votes", F.count(F.lit(1)).over(W.partitionBy("rid", "tid", "diagonal"))).withColumn("fresh", fresh)
    hits = hits.withColumn("island", F.sum("fresh").over(by.rowsBetween(W.unboundedPreceding, 0)))
    before = F.max("t").over(W.partitionBy("rid", "tid", "island").orderBy("pos", "t").rowsBetween(W.unboundedPreceding, -1))
    hits = hits.withColumn("rises", F.coalesce(F.col("t") > before, F.lit(True)))
    whole = F.when((F.col("votes") == F.col("need")) & (F.col("t") == 0), F.col("diagonal").cast("long"))
    return hits.groupBy("rid", "tid", "label", "base", "need", "island").agg(
        F.min("pos").alias("start"), (F.max("pos") + 2).alias("end"), F.sum(F.col("rises").cast("int")).alias("in_order"),
        F.count(whole).alias("places"), F.min(whole).alias("first"), F.max(whole).alias("last"),
    )


def spans(docs: DataFrame, near: int = 2, share: float = 0.75) -> DataFrame:
    """Verified spans: (rid, tid, label, base, start, end, share, places, first, last), words from ``start`` to before ``end``.

    A base phrase has ``places`` whole occurrences in its span, from ``first`` to ``last``.
    """
    found = islands(docs, near).withColumn("share", F.when(F.col("base"), 1.0).otherwise(F.col("in_order") / F.col("need")))
    # Short wordings must be whole; long ones may have lost some words.
    good = F.when(F.col("base"), F.col("places") > 0).otherwise(F.col("share") >= F.when(F.col("need") <= 5, 1.0).otherwise(share))
    return found.where(good).select("rid", "tid", "label", "base", "start", "end", "share", "places", "first", "last")


def license_scan(docs: DataFrame) -> DataFrame:
    """One row per document row: counts, places and labels."""
    listed = lambda c: F.array_join(F.array_sort(F.collect_set(c)), ",")
    exact = lambda c: F.when(F.col("base"), F.col(c))
    found = spans(docs).groupBy("rid").agg(
        F.sum(exact("places")).alias("n_base"), F.min(exact("first")).alias("first_word"), F.max(exact("last")).alias("last_word"),
        listed(exact("label")).alias("base_labels"), listed("label").alias("labels"), F.max("share").alias("score"),
    )
    every = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("doc_id", "text").alias("rid"), F.size(words(F.col("text"))).cast("long").alias("n_words"))
    return every.join(found, "rid", "left").select(
        "doc_id", "n_words", F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"), "first_word", "last_word",
        F.coalesce("base_labels", F.lit("")).alias("base_labels"), F.coalesce("labels", F.lit("")).alias("labels"), F.coalesce("score", F.lit(0.0)).alias("score"),
    )
