"""License scans (operator 4): diagonal voting, native DataFrame functions only.

All rolling hashes of GRAM words of every text are joined with the positions of the same hashes in the templates. A hit
votes for its diagonal: the text position at which the template would begin. A base phrase stands where a diagonal has
all its votes. For other templates, neighbouring diagonals (offsets that differ by MAX_SHIFT words or fewer, as words
put in or left out make them) are merged, and the merged span is verified: each hit template position is read on its
diagonal of most votes, positions must stand in the template's order in the text (those that step back don't count), and
the words under them must be LEAST_SHARE of the template's. Templates are granting clauses and statements of one line,
and whole notices. A text's score is the largest share over its templates, whole base phrases counting 1.

Words are runs of ASCII digits, letters (A-Z read as a-z) and all characters beyond ASCII.
Defined results: null text is empty: no words, no labels, score 0; repeated rows each get their own equal row; null
doc_id is kept; rows are told apart by doc_id and text, so ids need not be unique; an empty table gives no rows; other
columns are not read. Texts of any length are scanned whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from farcell.llm.common import id_and_text, written

GRAM = 3
MAX_SHIFT = 3
LEAST_SHARE = 0.75
# Phrases of the contract and their labels.
PHRASES = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))
# Granting clauses and statements of public licences, and their labels.
CLAUSES = (
    ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "mit"),
    ("licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license", "apache-2"),
    ("redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "bsd"),
    ("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "isc"),
    ("this work is licensed under the gnu general public license version 3", "gpl-3"),
    ("under the terms of the gnu general public license as published by the free software foundation", "gpl"),
    ("under the terms of the gnu lesser general public license as published by the free software foundation", "lgpl"),
    ("this source code form is subject to the terms of the mozilla public license v 2 0", "mpl-2"),
    ("this is free and unencumbered software released into the public domain", "unlicense"),
    ("licensed under a creative commons attribution 4 0 international license", "cc-by"),
    ("licensed under a creative commons attribution sharealike 4 0 international license", "cc-by-sa"),
    ("licensed under a creative commons attribution noncommercial 4 0 international license", "cc-by-nc"),
)
# Whole notices of public licences, and their labels.
_AS_IS = """the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of
merchantability fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any
claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software
or the use or other dealings in the software"""
_BSD_HEAD = """redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met
1 redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer
2 redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the
documentation and or other materials provided with the distribution"""
_BSD_TAIL = """this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to
the implied warranties of merchantability and fitness for a particular purpose are disclaimed in no event shall the copyright holder or
contributors be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement
of substitute goods or services loss of use data or profits or business interruption however caused and on any theory of liability whether in
contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the
possibility of such damage"""
_GNU = """this program is free software you can redistribute it and or modify it under the terms of the gnu {0} public license as published by the free
software foundation either version {1} of the license or at your option any later version this program is distributed in the hope that it will
be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu {0}
public license for more details you should have received a copy of the gnu {0} public license along with this program"""
NOTICES = tuple((" ".join(text.split()), label) for text, label in (
    ("""permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the
software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute
sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following
conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software """ + _AS_IS, "mit"),
    ("""licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain
a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed
under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for
the specific language governing permissions and limitations under the license""", "apache-2"),
    (_BSD_HEAD + " " + _BSD_TAIL, "bsd-2"),
    (_BSD_HEAD + """ 3 neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products
derived from this software without specific prior written permission """ + _BSD_TAIL, "bsd-3"),
    ("""permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above
copyright notice and this permission notice appear in all copies the software is provided as is and the author disclaims all warranties with
regard to this software including all implied warranties of merchantability and fitness in no event shall the author be liable for any special
direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract
negligence or other tortious action arising out of or in connection with the use or performance of this software""", "isc"),
    (_GNU.format("general", 3), "gpl-3"),
    (_GNU.format("general", 2), "gpl-2"),
    (_GNU.format("lesser general", 3), "lgpl-3"),
    (_GNU.format("affero general", 3), "agpl-3"),
    ("""this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file
you can obtain one at http mozilla org mpl 2 0""", "mpl-2"),
    ("""this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute
this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means""", "unlicense"),
))
TEMPLATES = CLAUSES + NOTICES
SPLIT = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def grams(words: str) -> Column:
    """Hashes of all runs of GRAM words of an array column."""
    n = F.size(words)
    every = F.transform(F.sequence(F.lit(1), n - (GRAM - 1)), lambda i: F.xxhash64(F.slice(F.col(words), i, F.lit(GRAM))))
    return F.when(n >= GRAM, every).otherwise(F.array().cast("array<long>"))


def templates(spark: SparkSession) -> DataFrame:
    """(hash, template, at): a fixed list of a few hundred rows."""
    rows = [(k, text.split(" ")) for k, (text, _) in enumerate(PHRASES + TEMPLATES)]
    return spark.createDataFrame(rows, "template int, words array<string>").select("template", F.posexplode(grams("words")).alias("at", "hash"))


def facts(spark: SparkSession) -> DataFrame:
    rows = [(k, label, len(text.split(" ")), k < len(PHRASES)) for k, (text, label) in enumerate(PHRASES + TEMPLATES)]
    return spark.createDataFrame(rows, "template int, label string, size int, base boolean")


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score) of every row."""
    spark = docs.sparkSession
    own = id_and_text(docs, id_col, text_col).withColumn("mark", F.xxhash64("text")).withColumn("low", F.translate("text", UPPER, LOWER))
    split = own.select("doc_id", "mark", F.filter(F.split("low", SPLIT), lambda w: w != "").alias("words"))
    every = split.select("doc_id", "mark", F.posexplode(grams("words")).alias("place", "hash"))
    # the templates are a constant list, so they may be broadcast at any input size
    met = every.join(F.broadcast(templates(spark)), "hash")
    votes = met.groupBy("doc_id", "mark", "template", (F.col("place") - F.col("at")).alias("diagonal")).agg(F.collect_set("at").alias("ats"))
    # phrases and notices both read the votes, which are few beside the texts: they are counted once
    votes = written(votes.join(F.broadcast(facts(spark)), "template"), "license-votes")
    # diagonals of one text and template in order; a gap over MAX_SHIFT begins a new span
    by = Window.partitionBy("doc_id", "mark", "template").orderBy("diagonal")
    new = F.coalesce(F.col("diagonal") - F.lag("diagonal").over(by) > MAX_SHIFT, F.lit(True))
    spans = votes.where("not base").withColumn("span", F.sum(new.cast("int")).over(by))
    # each template position keeps its best diagonal, so what is gathered has at most as many rows as the template has words
    text = ["doc_id", "mark"]
    one = spans.select(*text, "template", "label", "size", "span", F.struct(F.size("ats").alias("votes"), (-F.col("diagonal")).alias("back")).alias("best"), F.explode("ats").alias("at"))
    one = one.groupBy(*text, "template", "label", "size", "span", "at").agg(F.max("best").alias("best"))
    spots = one.groupBy(*text, "template", "label", "size", "span").agg(F.array_sort(F.collect_list(F.struct("at", (F.col("at") - F.col("best.back")).alias("place")))).alias("spots"))
    # positions in order: each beyond all places before it; then the words under them
    ordered = F.expr("aggregate(spots, named_struct('last', -1, 'ats', cast(array() as array<int>)), (s, p) -> if(p.place > s.last, named_struct('last', p.place, 'ats', concat(s.ats, array(p.at))), s), s -> s.ats)")
    words = F.size(F.array_distinct(F.flatten(F.expr(f"transform(ats, k -> sequence(k, k + {GRAM - 1}))"))))
    spans = spots.withColumn("ats", ordered).withColumn("share", words / F.col("size")).where(F.col("share") >= LEAST_SHARE)
    whole = votes.where("base").where(F.size("ats") == F.col("size") - (GRAM - 1))
    every = whole.select(*text, "label", "diagonal", F.lit(1.0).alias("share")).union(spans.select(*text, "label", F.lit(None).cast("int"), "share"))
    found = every.groupBy(*text).agg(
        F.count("diagonal").alias("n_base"), F.min("diagonal").alias("first_word"), F.max("diagonal").alias("last_word"), F.max("share").alias("score"),
        F.concat_ws(",", F.array_sort(F.collect_set(F.when(F.col("diagonal").isNotNull(), F.col("label"))))).alias("base_labels"),
        F.concat_ws(",", F.array_sort(F.collect_set("label"))).alias("labels"),
    )
    found = found.withColumnsRenamed({"doc_id": "found_id", "mark": "found_mark"})
    rows = own.select("doc_id", "mark", F.regexp_count("low", F.lit(WORD)).cast("long").alias("n_words"))
    joined = rows.join(found, rows.doc_id.eqNullSafe(found.found_id) & (rows.mark == found.found_mark), "left")
    return joined.select(
        "doc_id", "n_words", F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"), F.col("first_word").cast("long").alias("first_word"), F.col("last_word").cast("long").alias("last_word"),
        F.coalesce("base_labels", F.lit("")).alias("base_labels"), F.coalesce("labels", F.lit("")).alias("labels"), F.round(F.coalesce("score", F.lit(0.0)), 6).alias("score"),
    )


def sql() -> str:
    """The same in SQL, over word runs instead of their hashes."""
    listed = ", ".join(f"({k}, '{label}', '{text}', {k < len(PHRASES)})" for k, (text, label) in enumerate(PHRASES + TEMPLATES))
    return rf"""
WITH templates(template, label, body, base) AS (VALUES {listed}),
parts AS (SELECT template, label, base, string_split(body, ' ') AS w FROM templates),
facts AS (SELECT template, label, base, len(w) AS size FROM parts),
tgrams AS (SELECT template, i - 1 AS spot, list_slice(w, i, i + {GRAM - 1}) AS gram FROM parts, LATERAL (SELECT unnest(generate_series(1, len(w) - {GRAM - 1})) AS i)),
docs AS (SELECT row_number() OVER () AS rid, doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{SPLIT}'), lambda x: x <> '') AS w FROM documents),
dgrams AS (SELECT rid, i - 1 AS place, list_slice(w, i, i + {GRAM - 1}) AS gram FROM docs, LATERAL (SELECT unnest(generate_series(1, len(w) - {GRAM - 1})) AS i)),
met AS (SELECT d.rid, t.template, t.spot, d.place - t.spot AS diagonal FROM dgrams d JOIN tgrams t ON d.gram = t.gram),
votes AS (SELECT rid, template, diagonal, list(DISTINCT spot) AS ats FROM met GROUP BY ALL),
marked AS (SELECT v.*, f.label, f.base, f.size, coalesce(diagonal - lag(diagonal) OVER (PARTITION BY rid, template ORDER BY diagonal) > {MAX_SHIFT}, true) AS new FROM votes v JOIN facts f USING (template)),
spanned AS (SELECT *, sum(new::INT) OVER (PARTITION BY rid, template ORDER BY diagonal) AS span FROM marked),
spots AS (SELECT rid, template, label, size, span, spot, any_value(spot) + arg_max(diagonal, (len(ats), -diagonal)) AS place FROM (SELECT *, unnest(ats) AS spot FROM spanned WHERE NOT base) t GROUP BY rid, template, label, size, span, spot),
ordered AS (SELECT *, place > coalesce(max(place) OVER (PARTITION BY rid, template, span ORDER BY spot ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) AS on_way FROM spots),
shares AS (SELECT rid, label, count(DISTINCT k) / size AS share FROM (SELECT *, unnest(generate_series(spot, spot + {GRAM - 1})) AS k FROM ordered WHERE on_way) t GROUP BY rid, template, label, size, span HAVING count(DISTINCT k) / size >= {LEAST_SHARE}),
kept AS (SELECT rid, label, diagonal, 1.0::DOUBLE AS share FROM marked WHERE base AND len(ats) = size - {GRAM - 1} UNION ALL SELECT rid, label, NULL, share FROM shares),
found AS (
  SELECT rid, count(diagonal) AS n_base, min(diagonal) AS first_word, max(diagonal) AS last_word, max(share) AS score,
    coalesce(array_to_string(list_sort(list(DISTINCT label) FILTER (diagonal IS NOT NULL)), ','), '') AS base_labels, array_to_string(list_sort(list(DISTINCT label)), ',') AS labels
  FROM kept GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word, last_word::BIGINT AS last_word,
  coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, round(coalesce(score, 0.0)::DOUBLE, 6) AS score
FROM docs LEFT JOIN found USING (rid)
"""
