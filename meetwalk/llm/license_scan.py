"""Scans for licenses by diagonal voting.

Hashes of all word k-grams of the documents are joined with those of license templates. A match at
word i of a document and word j of a template votes for the diagonal i - j; neighbouring diagonals,
which an inserted or missing word makes, are merged. A span whose votes cover enough of its
template is a candidate, which is verified word by word: it counts if enough of the template's words
stand on its diagonals. DataFrame functions only.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meetwalk.llm.common import ascii_lower, bounded_hint, durable, table, text_of

SEPARATOR = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
GRAM = 4
#: Diagonals no further apart than this belong to one span.
DRIFT = 3
#: Share of a template's k-grams that a candidate must hold, and of its words that a span must hold.
COVER, WORDS = 0.6, 0.7

#: Fixed phrases and their labels.
PHRASES = {
    "under the mit license": "mit",
    "apache license version 2": "apache-2",
    "cc by nc": "cc-by-nc",
}

#: Fixed texts: public licenses and the notices by which works are put under one, by label.
TEMPLATES = {
    "mit-text": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
        "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    ),
    "mit": ("Released under the MIT License", "Licensed under the MIT License"),
    "apache-2": (
        "Licensed under the Apache License, Version 2.0",
        "you may not use this file except in compliance with the License",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    ),
    "bsd": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    ),
    "isc": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    ),
    "zlib": (
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    ),
    "unlicense": (
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    ),
    "gpl": (
        "This work is licensed under the GNU General Public License, version 3",
        "Licensed under the GNU General Public License",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>.",
    ),
    "mpl-2": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    ),
    "cc-by-nc": ("This work is licensed under CC BY-NC 4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
    "cc-by": ("This work is licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    "reserved": (
        "All rights reserved. No part of this publication may be reproduced, distributed, or transmitted in any form or by any means, including photocopying, recording, or other electronic or mechanical methods, without the prior written permission of the publisher, except in the case of brief quotations embodied in critical reviews and certain other noncommercial uses permitted by copyright law.",
    ),
}


def words_of(text: str) -> list[str]:
    """The words of a template: ASCII only, so the general rule is a split."""
    return [w for w in re.split(SEPARATOR, re.sub("[A-Z]", lambda m: m[0].lower(), text)) if w]


def _numbered(templates: dict[str, tuple[str, ...]]) -> list[tuple[str, list[str]]]:
    """(label, words) of the templates of at least GRAM words; their places are their numbers."""
    rows = [(label, words_of(t)) for label, texts in templates.items() for t in texts]
    return [r for r in rows if len(r[1]) >= GRAM]


def _template_rows(spark: SparkSession, templates: dict[str, tuple[str, ...]]) -> DataFrame:
    """(gram, template, at, grams): a fixed table of some thousand rows."""
    df = spark.createDataFrame([(k, words) for k, (_, words) in enumerate(_numbered(templates))], "template int, words array<string>")
    return df.select("template", (F.size("words") - GRAM + 1).alias("grams"), F.posexplode(_rolling(F.col("words"))).alias("at", "gram"))


def _rolling(words: Column) -> Column:
    """Rolling hashes of the k-grams of an array of words: hashes of words, combined four by four."""
    n = F.size(words) - GRAM + 1
    parts = [F.slice(words, k + 1, F.greatest(n, F.lit(0))) for k in range(GRAM)]
    zipped = F.arrays_zip(*[p.alias(f"w{k}") for k, p in enumerate(parts)])
    return F.transform(zipped, lambda z: F.xxhash64(*[z[f"w{k}"] for k in range(GRAM)]))


def _words(text: Column) -> Column:
    """All words joined by single spaces."""
    return F.trim(F.regexp_replace(ascii_lower(text), SEPARATOR, " "))


def _spaces(s: Column) -> Column:
    return F.length(s) - F.length(F.replace(s, F.lit(" "), F.lit("")))


def _phrases(padded: Column, n_words: Column, phrases: dict[str, str]) -> list[Column]:
    """An array of (label, places, first, last) for the phrases that stand in a text. padded has a
    space at each end; a phrase between spaces stands at a word, and pieces between phrases tell
    how many words come before."""
    out = []
    for phrase, label in phrases.items():
        pieces = F.split(padded, f"(?<= ){re.escape(phrase)}(?= )", -1)
        length = len(phrase.split(" "))
        here = F.struct(
            F.lit(label).alias("label"),
            (F.size(pieces) - 1).cast("long").alias("places"),
            (_spaces(F.element_at(pieces, 1)) - 1).cast("long").alias("first"),
            (n_words - (_spaces(F.element_at(pieces, -1)) - 1) - length).cast("long").alias("last"),
        )
        out.append(F.when(padded.contains(f" {phrase} "), here))
    return out


def candidates(docs: DataFrame, templates: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """(doc_id, mark, template, diagonals, first, last): spans whose votes cover enough of a
    template, with the diagonals that are merged in them.

    docs: doc_id, mark and joined, its words joined by spaces; mark, a hash of them, tells apart
    rows that share a doc_id. All k-grams of all documents are joined; the template side is a fixed
    table, so broadcasting it is safe at any size of the input."""
    spark = docs.sparkSession
    table_rows = F.broadcast(_template_rows(spark, templates or TEMPLATES))
    grams = docs.select("doc_id", "mark", F.posexplode(_rolling(F.split("joined", " "))).alias("pos", "gram"))
    votes = grams.join(table_rows, "gram").select("doc_id", "mark", "template", "grams", "at", "pos", (F.col("pos") - F.col("at")).alias("diagonal"))
    lines = votes.groupBy("doc_id", "mark", "template", "grams", "diagonal").agg(F.collect_set("at").alias("ats"), F.min("pos").alias("first"), F.max("pos").alias("last"))
    along = Window.partitionBy("doc_id", "mark", "template").orderBy("diagonal")
    apart = F.coalesce(F.col("diagonal") - F.lag("diagonal").over(along) > DRIFT, F.lit(True))
    merged = lines.withColumn("_new", apart.cast("int")).withColumn("_span", F.sum("_new").over(along))
    merged = merged.groupBy("doc_id", "mark", "template", "grams", "_span").agg(
        F.array_distinct(F.flatten(F.collect_list("ats"))).alias("ats"), F.array_sort(F.collect_list("diagonal")).alias("diagonals"), F.min("first").alias("first"), (F.max("last") + GRAM - 1).alias("last")
    )
    return merged.filter(F.size("ats") / F.col("grams") >= COVER).select("doc_id", "mark", "template", "diagonals", "first", "last")


def _verified(words: Column, found: str, templates: dict[str, tuple[str, ...]]) -> Column:
    """Of the candidates in found: label, first, last and cover, the share of the template's words
    that stand on the candidate's diagonals; only spans with enough of them."""
    numbered = _numbered(templates)
    texts = F.array(*[F.lit(w) for _, w in numbered])
    labels = F.array(*[F.lit(label) for label, _ in numbered])

    def checked(c: Column) -> Column:
        own = F.element_at(texts, c["template"] + 1)
        on = F.transform(own, lambda w, j: F.exists(c["diagonals"], lambda d: (d + j >= 0) & (F.get(words, (d + j).cast("int")) == w)))
        cover = F.size(F.filter(on, lambda x: F.coalesce(x, F.lit(False)))) / F.size(own)
        return F.struct(F.element_at(labels, c["template"] + 1).alias("label"), c["first"].alias("first"), c["last"].alias("last"), cover.alias("cover"))

    return F.filter(F.transform(found, checked), lambda c: c["cover"] >= WORDS)


def scan(docs: DataFrame, templates: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """One row per row of docs: doc_id, n_words, base (phrases found: label, places, first, last)
    and found (verified spans of templates: label, first and last word, cover), null if there is no
    candidate. A null text counts as empty: no word, nothing found. Rows that share a doc_id, or
    have none, are kept apart; only rows that repeat the text too share what is found in it."""
    rows = docs.select("doc_id", _words(text_of(docs)).alias("joined"))
    rows = rows.withColumn("mark", F.xxhash64("joined"))
    # Candidates are few, and come back to their rows by id and hash.
    some = durable(candidates(rows, templates).groupBy("doc_id", "mark").agg(F.sort_array(F.collect_list(F.struct("template", "first", "last", "diagonals"))).alias("some")))
    some = some.select(F.col("doc_id").alias("_doc"), F.col("mark").alias("_mark"), "some")
    some = bounded_hint(some, some.count())
    held = rows.join(some, rows["doc_id"].eqNullSafe(some["_doc"]) & (rows["mark"] == some["_mark"]), "left")
    n_words = F.when(F.col("joined") == "", 0).otherwise(_spaces(F.col("joined")) + 1)
    padded = F.concat(F.lit(" "), "joined", F.lit(" "))
    found = F.when(F.col("some").isNotNull(), _verified(F.split("joined", " "), "some", templates or TEMPLATES))
    return held.select("doc_id", n_words.cast("long").alias("n_words"), F.array_compact(F.array(*_phrases(padded, n_words, PHRASES))).alias("base"), found.alias("found"))


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = scan(table(spark, sf_dir, "documents"))
    labels = F.transform("base", lambda b: b["label"])
    found = F.coalesce(F.transform("found", lambda f: f["label"]), F.expr("cast(array() as array<string>)"))
    best = F.coalesce(F.array_max(F.transform("found", lambda f: f["cover"])), F.lit(0.0))
    return rows.select(
        "doc_id",
        "n_words",
        F.aggregate("base", F.lit(0).cast("long"), lambda acc, b: acc + b["places"]).alias("n_base"),
        F.array_min(F.transform("base", lambda b: b["first"])).alias("first_word"),
        F.array_max(F.transform("base", lambda b: b["last"])).alias("last_word"),
        F.array_join(F.array_sort(F.array_distinct(labels)), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_distinct(F.concat(labels, found))), ",").alias("labels"),
        F.when(F.size("base") > 0, F.lit(1.0)).otherwise(best).alias("score"),
    )


def oracle_sql() -> str:
    """The query in SQL, with k-grams as word lists in place of hashes."""
    quoted = lambda ws: "[" + ", ".join(f"'{w}'" for w in ws) + "]"
    templates = ", ".join(f"({k}, '{label}', {quoted(ws)})" for k, (label, ws) in enumerate(_numbered(TEMPLATES)))
    phrases = ", ".join(f"({quoted(p.split(' '))}, '{label}')" for p, label in PHRASES.items())
    upper = "".join(map(chr, range(65, 91)))
    return rf"""
WITH d AS (SELECT doc_id, trim(regexp_replace(translate(coalesce(text, ''), '{upper}', '{upper.lower()}'), '{SEPARATOR}', ' ', 'g'), ' ') AS joined FROM documents),
n AS (SELECT doc_id, CASE WHEN joined = '' THEN []::VARCHAR[] ELSE string_split(joined, ' ') END AS w FROM d),
p AS (SELECT * FROM (VALUES {phrases}) v(p, label)),
base AS (SELECT doc_id, label, i - 1 AS j FROM (SELECT doc_id, w, unnest(generate_series(1, len(w))) AS i FROM n) JOIN p ON w[i:i + len(p) - 1] = p),
t AS (SELECT template, label, len(ws) - {GRAM - 1} AS grams, i - 1 AS j, ws[i:i + {GRAM - 1}] AS g FROM (SELECT *, unnest(generate_series(1, len(ws) - {GRAM - 1})) AS i FROM (VALUES {templates}) v(template, label, ws))),
g AS (SELECT doc_id, i - 1 AS pos, w[i:i + {GRAM - 1}] AS g FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - {GRAM - 1})) AS i FROM n)),
lines AS (SELECT doc_id, template, label, grams, pos - j AS diagonal, list(DISTINCT j) AS ats FROM g JOIN t USING (g) GROUP BY ALL),
cut AS (SELECT *, CASE WHEN diagonal - lag(diagonal) OVER o <= {DRIFT} THEN 0 ELSE 1 END AS new FROM lines WINDOW o AS (PARTITION BY doc_id, template ORDER BY diagonal)),
spans AS (SELECT *, sum(new) OVER (PARTITION BY doc_id, template ORDER BY diagonal) AS span FROM cut),
cand AS (SELECT doc_id, template, list(diagonal) AS ds FROM spans GROUP BY doc_id, template, grams, span HAVING len(list_distinct(flatten(list(ats)))) / grams >= {COVER}),
places AS (SELECT c.doc_id, c.template, c.ds, v.label, v.ws, n.w, unnest(generate_series(1, len(v.ws))) AS j FROM cand c JOIN n ON n.doc_id = c.doc_id JOIN (VALUES {templates}) v(template, label, ws) ON v.template = c.template),
found AS (SELECT doc_id, label, count(*) FILTER (len(list_filter(ds, lambda d: d + j >= 1 AND w[d + j] = ws[j])) > 0) / len(ANY_VALUE(ws)) AS cover
  FROM places GROUP BY doc_id, template, label, ds HAVING cover >= {WORDS}),
b AS (SELECT doc_id, count(*) AS n_base, min(j) AS first_word, max(j) AS last_word, list(DISTINCT label) AS labels FROM base GROUP BY doc_id),
f AS (SELECT doc_id, list(DISTINCT label) AS labels, max(cover) AS cover FROM found GROUP BY doc_id)
SELECT n.doc_id, len(w) AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word,
       coalesce(array_to_string(list_sort(b.labels), ','), '') AS base_labels,
       coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(b.labels, []), coalesce(f.labels, [])))), ','), '') AS labels,
       CASE WHEN n_base > 0 THEN 1.0 ELSE coalesce(cover, 0.0) END::DOUBLE AS score
FROM n LEFT JOIN b USING (doc_id) LEFT JOIN f USING (doc_id)
"""
