"""License scans by diagonal voting, in DataFrame functions only.

Every rolling word k-gram of every text is hashed and joined with the positions of the same hash in
the license templates, a fixed table that is broadcast. Hits of one template whose offsets agree lie
on one diagonal; diagonals are summed, neighbouring ones merged, and a merged span is accepted if the
verified hits cover enough of the template's words.

Defined cases: null and wordless texts have zero words and no label; a text with fewer words than k
has base labels only; repeated rows each get the same result; null ids are kept; empty tables give an
empty table; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.llm.common import ascii_lower, read

#: Base phrases and their labels; the third entry is the word that is asked for first.
PHRASES = (
    ("under the mit license", "mit", "mit"),
    ("apache license version 2", "apache-2", "apache"),
    ("cc by nc", "cc-by-nc", "nc"),
)
#: Fixed values: (label, words) of license templates.
TEMPLATES = (
    ("mit", "released under the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software"),
    ("apache-2", "licensed under the apache license version 2 0"),
    ("apache-2", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license"),
    ("gpl-3", "licensed under the gnu general public license version 3"),
    ("gpl-3", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc-by-nc", "this work is licensed under a creative commons attribution noncommercial 4 0 international license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness in no event shall the author be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this software"),
    ("bsd-2", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution this software is provided by the copyright holders and contributors as is"),
    ("bsd-3", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission"),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
)
#: Words in a gram, widest step between merged diagonals, words between merged parts, template share to accept.
K, DRIFT, GAP, COVER = 3, 3, 12, 0.8
_PARTING = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words_column(text: str):
    """array<string>: the words of a text after lower-casing A-Z."""
    return F.array_remove(F.split(ascii_lower(F.coalesce(F.col(text), F.lit(""))), _PARTING), "")


def _grams(words: str):
    """array<struct<w, h>>: the words and the hash of every k-gram."""
    n = F.size(words)

    def gram(w, i):
        joined = F.concat_ws(" ", w, *(F.get(F.col(words), i + j) for j in range(1, K)))
        return F.struct(joined.alias("w"), F.xxhash64(joined).alias("h"))

    return F.when(n >= K, F.transform(F.slice(words, 1, n - (K - 1)), gram))


def template_grams(spark: SparkSession, templates=TEMPLATES) -> DataFrame:
    """(template, label, t_words, t_pos, t_gram, h): the grams of the templates, some hundred rows."""
    rows = ", ".join(f"({i}, '{label}', '{words}')" for i, (label, words) in enumerate(templates))
    table = spark.sql(f"SELECT * FROM VALUES {rows} AS t(template, label, body)").withColumn("words", F.split("body", " "))
    return table.select("template", "label", F.size("words").alias("t_words"), F.posexplode(_grams("words")).alias("t_pos", "g")).select(
        "template", "label", "t_words", "t_pos", F.col("g.w").alias("t_gram"), F.col("g.h").alias("h")
    )


def matched_spans(docs: DataFrame, key: str = "doc_id", text: str = "text", templates=TEMPLATES) -> DataFrame:
    """(key, _th, label, start, end, score): accepted spans of templates, in words, end exclusive."""
    keyed = docs.select(key, F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("_th"), words_column(text).alias("_words"))
    grams = keyed.select(key, "_th", F.posexplode(_grams("_words")).alias("pos", "g")).select(key, "_th", "pos", F.col("g.w").alias("w"), F.col("g.h").alias("h"))
    hits = grams.join(F.broadcast(template_grams(docs.sparkSession, templates)), "h").where(F.col("w") == F.col("t_gram"))  # all words of the gram
    place = [key, "_th", "template", "label", "t_words"]
    # sets, so that repeated rows of a document don't count twice
    diagonals = hits.groupBy(*place, (F.col("pos") - F.col("t_pos")).alias("diagonal")).agg(
        F.collect_set(F.struct("pos", "t_pos")).alias("seen"), F.min("pos").alias("first"), F.max("pos").alias("last")
    )
    order = Window.partitionBy(*place).orderBy("diagonal", "first")
    apart = (F.col("diagonal") - F.lag("diagonal").over(order) > DRIFT) | (F.col("first") - F.max("last").over(order.rowsBetween(Window.unboundedPreceding, -1)) > GAP)
    grouped = diagonals.withColumn("_new", F.coalesce(apart, F.lit(True)).cast("int")).withColumn("_group", F.sum("_new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    merged = grouped.groupBy(*place, "_group").agg(F.flatten(F.collect_list("seen")).alias("seen"), F.min("first").alias("start"), (F.max("last") + K).alias("end"))
    covered = F.size(F.array_distinct(F.flatten(F.transform("seen", lambda s: F.sequence(s["t_pos"], s["t_pos"] + (K - 1))))))
    scored = merged.withColumn("score", covered / F.col("t_words"))
    return scored.where((F.col("score") >= COVER) & (F.col("end") - F.col("start") <= F.col("t_words") * 1.5 + GAP)).select(key, "_th", "label", "start", "end", "score")


def _places(words: str, phrase: str, ask: str):
    """array<int>: where the words of a phrase stand consecutively."""
    parts = phrase.split(" ")
    n = F.size(words)

    def stands(i):
        found = F.get(F.col(words), i) == parts[0]
        for j, p in enumerate(parts[1:], 1):
            found = found & (F.get(F.col(words), i + j) == p)
        return found

    return F.when(
        (n >= len(parts)) & F.array_contains(words, ask) & F.array_contains(words, parts[0]),
        F.filter(F.sequence(F.lit(0), F.greatest(n - len(parts), F.lit(0))), stands),
    ).otherwise(F.array().cast("array<int>"))


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", templates=TEMPLATES) -> DataFrame:
    """(key, n_words, n_base, first_word, last_word, base_labels, labels, score) of every whole text."""
    worded = docs.select(key, F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("_th"), words_column(text).alias("_words"))
    placed = worded.select(key, "_th", F.size("_words").cast("bigint").alias("n_words"), *(_places("_words", p, ask).alias(f"_p{i}") for i, (p, _, ask) in enumerate(PHRASES)))
    every = F.concat(*(F.col(f"_p{i}") for i in range(len(PHRASES))))
    own = F.array_compact(F.array(*(F.when(F.size(f"_p{i}") > 0, F.lit(label)) for i, (_, label, _) in enumerate(PHRASES))))
    base = placed.select(
        key, "_th", "n_words", F.size(every).cast("bigint").alias("n_base"),
        F.array_min(every).cast("bigint").alias("first_word"), F.array_max(every).cast("bigint").alias("last_word"), own.alias("_base"),
    )
    found = matched_spans(docs, key, text, templates).groupBy(key, "_th").agg(F.collect_set("label").alias("_labels"), F.max("score").alias("_score"))
    b, f = base.alias("b"), found.alias("f")
    joined = b.join(f, F.col(f"b.{key}").eqNullSafe(F.col(f"f.{key}")) & (F.col("b._th") == F.col("f._th")), "left")
    text_of = lambda a: F.array_join(F.array_sort(F.array_distinct(a)), ",")
    return joined.select(
        F.col(f"b.{key}").alias(key), "n_words", "n_base", "first_word", "last_word", text_of(F.col("_base")).alias("base_labels"),
        text_of(F.concat("_base", F.coalesce("_labels", F.array().cast("array<string>")))).alias("labels"),
        F.greatest(F.coalesce("_score", F.lit(0.0)), F.when(F.col("n_base") > 0, 1.0).otherwise(0.0)).alias("score"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(read(spark, sf_dir, "documents"))
