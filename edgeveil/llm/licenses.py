"""License scan by diagonal voting.

Every k-gram of words of every text is joined to the places where it occurs in a small
set of notice templates (fixed texts, so that side is broadcast). A match at word i of the
text and word j of a template votes for the offset diagonal i - j. A match takes along the
words that follow it, so that no text is shuffled. Votes are added up per text, template and
diagonal, and neighbouring diagonals (inserted or dropped words move a notice to the next
one) are merged where no more than half a template's length lies between them. A merged
span is verified in order: the longest common subsequence of its words and the template's,
one bit of a long per template word, must hold enough of the template. Templates of over
62 words are voted on and verified in parts of at most that length, so the CONTEXT words
that a match takes along fill every such gap.

Base phrases are counted wherever their words stand consecutively.

Defined results: null text is empty text (no words, no labels, score 0); repeated rows
are scanned alike; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeveil.llm.common import table

#: Phrases and the labels they give.
PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
#: Public license notices and the usual one-line statements, by label.
TEMPLATES = (
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("apache-2.0", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0"),
    ("apache-2.0", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution"),
    ("bsd-3-clause", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl", "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu general public license for more details"),
    ("lgpl", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version"),
    ("agpl", "you should have received a copy of the gnu affero general public license along with this program"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0"),
    ("epl-2.0", "this program and the accompanying materials are made available under the terms of the eclipse public license 2 0"),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by", "this work is licensed under the creative commons attribution 4 0 international license to view a copy of this license visit http creativecommons org licenses by 4 0"),
    ("cc-by-sa", "this work is licensed under a creative commons attribution sharealike 4 0 international license"),
    ("cc0", "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies"),
    ("unlicense", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software"),
    ("mit", "released under the mit license"),
    ("mit", "this project is licensed under the terms of the mit license"),
    ("apache-2.0", "licensed under the apache license version 2 0"),
    ("gpl", "licensed under the gnu general public license version 3"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc-by-nc", "licensed under a creative commons attribution noncommercial 4 0 international license"),
)
K, LEAST_SHARE, PART, CONTEXT = 4, 0.7, 62, 32
SPLIT = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(text: Column) -> Column:
    """Lower case for A-Z alone. Where nothing but ASCII could change, lower() does the same and faster."""
    plain = F.octet_length(text) == F.length(text)
    return F.when(plain, F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def template_grams(spark: SparkSession, templates: Sequence[tuple[str, str]] = TEMPLATES, k: int = K) -> DataFrame:
    """template, label, n (its words), bits (word -> the bits of its places), j, gram: one row per k-gram."""
    rows = []
    for label, text in templates:
        words = text.split(" ")
        cuts = -(-len(words) // PART)  # parts of even length
        for i in range(cuts):
            rows.append((len(rows), label, " ".join(words[i * len(words) // cuts : (i + 1) * len(words) // cuts])))
    t = spark.createDataFrame(rows, "template int, label string, body string").withColumn("tw", F.split("body", " "))
    places = lambda w: F.aggregate("tw", F.struct(F.lit(0).cast("long").alias("bits"), F.expr("1L").alias("at")), lambda a, x: F.struct(F.when(x == w, a["bits"].bitwiseOR(a["at"])).otherwise(a["bits"]).alias("bits"), (a["at"] * 2).alias("at")), lambda a: a["bits"])
    t = t.withColumn("bits", F.map_from_arrays(F.array_distinct("tw"), F.transform(F.array_distinct("tw"), places)))
    t = t.select("template", "label", "bits", F.size("tw").alias("n"), "tw", F.explode(F.sequence(F.lit(0), F.size("tw") - k)).alias("j"))
    return t.select("template", "label", "bits", "n", "j", F.xxhash64(*[F.get("tw", F.col("j") + i) for i in range(k)]).alias("gram"))


def words_table(docs: DataFrame) -> DataFrame:
    text = ascii_lower(F.coalesce("text", F.lit("")))
    return docs.select("doc_id", F.monotonically_increasing_id().alias("rid"), F.filter(F.split(text, SPLIT), lambda w: w != "").alias("words"))


def common_words(words: Column, bits: Column, n: Column) -> Column:
    """Length of the longest common subsequence of words and a template of n <= 62 words given as bits."""
    full = F.call_function("shiftleft", F.expr("1L"), n) - 1

    def step(row, w):
        held = row.bitwiseAND(F.coalesce(F.try_element_at(bits, w), F.expr("0L")))
        return (row + held).bitwiseOR(row - held).bitwiseAND(full)

    return n - F.bit_count(F.aggregate(words, full, step))


def template_spans(words: DataFrame, templates: Sequence[tuple[str, str]] = TEMPLATES, k: int = K, least: float = LEAST_SHARE) -> DataFrame:
    """Accepted spans: rid, label, first, last (words of the text), share (of the template's words)."""
    spark = words.sparkSession
    grams = template_grams(spark, templates, k)
    long_enough = words.where(F.size("words") >= k)
    # the words go along only as far as the broadcast join: what leaves it is matches
    rolled = long_enough.select("rid", "words", F.posexplode(F.transform(F.sequence(F.lit(0), F.size("words") - k), lambda i: F.xxhash64(*[F.get("words", i + x) for x in range(k)]))).alias("i", "gram"))
    hit = rolled.join(F.broadcast(grams.select("template", "n", "j", "gram")), "gram")
    hit = hit.select("rid", "template", "n", (F.col("i") - F.col("j")).alias("diagonal"), "i", "j", F.slice("words", F.col("i") + 1, F.lit(k + CONTEXT)).alias("piece"))
    reach = k + F.ceil(F.col("n") / 2)
    along = Window.partitionBy("rid", "template", "diagonal").orderBy("i")
    hit = hit.withColumn("cut", F.sum(F.coalesce((F.col("i") - F.lag("i").over(along) > reach).cast("int"), F.lit(0))).over(along))
    votes = hit.groupBy("rid", "template", "n", "diagonal", "cut").agg(F.count("*").alias("votes"), F.min("i").alias("i0"), F.max("i").alias("i1"), F.collect_list(F.struct("i", "piece")).alias("hits"))
    near = Window.partitionBy("rid", "template").orderBy("i0", "diagonal")
    far = F.col("i0") > F.max("i1").over(near.rowsBetween(Window.unboundedPreceding, -1)) + reach
    votes = votes.withColumn("run", F.sum(F.coalesce(far.cast("int"), F.lit(0))).over(near))
    merged = votes.groupBy("rid", "template", "run").agg(F.sum("votes").alias("votes"), F.min("i0").alias("first"), (F.max("i1") + k - 1).alias("last"), F.array_sort(F.flatten(F.collect_list("hits"))).alias("hits"))
    bodies = grams.select("template", "label", "n", "bits").dropDuplicates(["template"])
    merged = merged.join(F.broadcast(bodies), "template")
    # the words of the span: of each match those up to the next one
    upto = lambda h, x: F.coalesce(F.get("hits", x + 1)["i"] - h["i"], F.lit(k))
    merged = merged.withColumn("span", F.flatten(F.transform("hits", lambda h, x: F.slice(h["piece"], F.lit(1), upto(h, x)))))
    merged = merged.withColumn("share", common_words(F.col("span"), F.col("bits"), F.col("n")) / F.col("n"))
    return merged.where(F.col("share") >= least).select("rid", "label", "first", "last", "share")


def _stands(parts: list[str]):
    """A test whether the parts stand in `words` from place i on."""
    return lambda i: reduce(lambda a, b: a & b, [F.get("words", i + n).eqNullSafe(F.lit(x)) for n, x in enumerate(parts)])


def scan(docs: DataFrame, phrases: dict[str, str] = PHRASES, templates: Sequence[tuple[str, str]] = TEMPLATES, **options) -> DataFrame:
    words = words_table(docs)
    found = template_spans(words, templates, **options).groupBy("rid").agg(F.collect_set("label").alias("found"), F.max("share").alias("share"))
    places = {}
    joined = F.array_join("words", " ")
    w = words.withColumn("line", F.concat(F.lit(" "), joined, F.lit(" ")))
    for phrase in phrases:
        starts = F.filter(F.sequence(F.lit(0), F.size("words") - 1), _stands(phrase.split(" ")))
        places[phrase] = F.when(F.contains("line", F.lit(f" {phrase} ")), starts).otherwise(F.array().cast("array<int>"))
    w = w.select("doc_id", "rid", F.size("words").cast("long").alias("n_words"), *[places[p].alias(f"p{n}") for n, p in enumerate(phrases)])
    columns = [f"p{n}" for n in range(len(phrases))]
    w = w.withColumn("all", F.flatten(F.array(*columns))).withColumn("base", F.array_compact(F.array(*[F.when(F.size(c) > 0, label) for c, label in zip(columns, phrases.values(), strict=True)])))
    w = w.join(found, "rid", "left")
    base = F.array_sort(F.array_distinct("base"))
    every = F.array_sort(F.array_distinct(F.concat("base", F.coalesce("found", F.array().cast("array<string>")))))
    score = F.when(F.size("base") > 0, 1.0).otherwise(F.coalesce("share", F.lit(0.0)))
    return w.select(
        "doc_id", "rid", "n_words", F.size("all").cast("long").alias("n_base"), F.array_min("all").cast("long").alias("first_word"), F.array_max("all").cast("long").alias("last_word"),
        F.array_join(base, ",").alias("base_labels"), F.array_join(every, ",").alias("labels"), score.alias("score"),
    )


def op8_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents")).drop("rid")
