"""License scans by diagonal voting, in DataFrame operations only.

Every text's rolling hashes of two and of three words meet those of the license templates in a join; each meeting,
once its words are found equal, votes for the offset (diagonal) between text and template.  A phrase stands where
one diagonal has all its votes.  For the notices, neighbouring diagonals are merged into bands, and a band is
verified by aligning it: its votes are read in the order of the text and only those that also go forward in the
template count, each with the words that it adds.  A span is accepted when the words so aligned make up enough of
the template and of the span itself; a run of words that is merely repeated adds nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

# Phrases that count wherever their words stand consecutively, and their labels.
PHRASES = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}
# The granting paragraphs of well-known licenses and the notices that stand for longer ones, in the
# words of their public texts; found also when some words are added, lost or changed.
NOTICES = {
    "mit": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions",
    "apache": "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied",
    "gpl": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version this program is distributed in the hope that it will be useful but without any warranty",
    "lgpl": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version this library is distributed in the hope that it will be useful but without any warranty",
    "agpl": "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "bsd": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "mpl": "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0",
    "isc": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "zlib": "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions",
    "cc-by": "this work is licensed under a creative commons attribution 4 0 international license",
    "cc-by-sa": "this work is licensed under a creative commons attribution sharealike 4 0 international license",
    "unlicense": "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means",
}
GRAM = 3  # words of a notice that vote together; the phrases, some of two words, vote by pairs
PAIR = 2
NEIGHBOURS = 4  # diagonals that far apart belong together: so many words may be added or lost between two votes
COVER = 0.6  # of the template's words, by those aligned
DENSE = 0.5  # of the span's words


def templates() -> list[tuple[int, str, bool, list[str]]]:
    """(number, label, whether a phrase, words) of each template; this list is the code's own and bounded."""
    named = [(label, text, True) for text, label in PHRASES.items()] + [(label, text, False) for label, text in NOTICES.items()]
    return [(k, label, phrase, text.split()) for k, (label, text, phrase) in enumerate(named)]


def words_of(text: Column) -> Column:
    """A-Z lower-cased.  The sign of kelvin, which would turn into an ASCII letter, is put out of reach first; a dotted I
    keeps its dot as a second character, so no word with it equals one of ASCII."""
    lower = F.lower(F.replace(F.coalesce(text, F.lit("")), F.lit("\u212a"), F.lit("\u00e9")))
    return F.regexp_extract_all(lower, F.lit(WORD), F.lit(0))


def gram_hashes(words: Column) -> tuple[Column, Column]:
    """Hashes of each word with the next one, and with the next two: the second continues the first.  At the end
    of the text the missing words count for nothing; the words are compared after the join."""
    two = F.zip_with(words, F.slice(words, 2, F.size(words)), lambda a, b: F.xxhash64(a, b))
    return two, F.zip_with(two, F.slice(words, 3, F.size(words)), lambda h, c: F.xxhash64(h, c))


def _index(spark) -> DataFrame:
    """(h, template, place, size, gram) of all the templates' grams, and an entry that every text meets once."""
    rows = []
    for number, _, phrase, words in templates():
        size = PAIR if phrase else GRAM
        rows += [(number, place, words[place : place + size]) for place in range(len(words) - size + 1)]
    made = spark.createDataFrame(rows, "template int, place int, gram array<string>")
    two, three = gram_hashes(F.col("gram"))
    made = made.select(F.when(F.size("gram") == PAIR, two[0]).otherwise(three[0]).alias("h"), "template", "place", F.size("gram").alias("size"), "gram")
    own = spark.createDataFrame([(_MARK, -1, 0, 0, [])], "h long, template int, place int, size int, gram array<string>")
    return made.unionByName(own)


_MARK = -1  # the hash of the entry that keeps one row for each text


def votes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, row, n_words, template, at, place): each meeting of a gram of a text with one of a template, whose
    words are equal, and one row with template -1 for each text."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.monotonically_increasing_id().alias("row"), words_of(F.col(text_col)).alias("words"))
    two, three = gram_hashes(F.col("words"))
    keyed = rows.select("doc_id", "row", "words", F.size("words").alias("n"), F.concat(F.array(F.lit(_MARK).cast("long")), two, three).alias("keys"))
    met = keyed.select("doc_id", "row", "words", "n", F.posexplode("keys").alias("k", "h")).join(F.broadcast(_index(docs.sparkSession)), "h")
    at = F.when(F.col("k") > F.col("n"), F.col("k") - F.col("n") - 1).otherwise(F.col("k") - 1)
    equal = (F.col("template") < 0) & (F.col("k") == 0) | (F.col("template") >= 0) & (F.col("k") > 0) & (F.slice("words", F.greatest(at, F.lit(0)) + 1, F.col("size")) == F.col("gram"))
    return met.where(equal).select("doc_id", "row", F.col("n").cast("long").alias("n_words"), "template", at.alias("at"), "place")


def _aligned(hits: Column) -> Column:
    """(first, last, words) of the votes, given as (at, place) in the order of the text, that also go forward in
    the template: the start of the first, the end of the last, and the words that they cover together."""
    start = F.struct(F.lit(-1).alias("first"), F.lit(-1).alias("at"), F.lit(-1).alias("place"), F.lit(0).alias("words"))

    def step(s, x):
        fresh = s["first"] < 0
        more = F.when(fresh, F.lit(GRAM)).otherwise(F.least(F.lit(GRAM), x["at"] - s["at"], x["place"] - s["place"]))
        on = F.struct(F.when(fresh, x["at"]).otherwise(s["first"]).alias("first"), x["at"].alias("at"), x["place"].alias("place"), (s["words"] + more).alias("words"))
        return F.when(fresh | (x["place"] > s["place"]) & (x["at"] > s["at"]), on).otherwise(s)

    return F.aggregate(hits, start, step, lambda s: F.struct(s["first"].alias("first"), (s["at"] + GRAM).alias("last"), s["words"].alias("words")))


def _apart(spans: Column) -> Column:
    """Of spans that overlap the one that covers most of its template and of itself, in the order of the text:
    licenses share sentences."""
    ranked = F.array_sort(F.transform(spans, lambda s: F.struct((-s["cover"] * s["dense"]).alias("rank"), s["first"].alias("first"), s["last"].alias("last"), s["label"].alias("label"), s["cover"].alias("cover"))))
    clear = lambda kept, s: ~F.exists(kept, lambda k: (k["first"] < s["last"]) & (s["first"] < k["last"]))
    chosen = F.aggregate(ranked, F.slice(ranked, 1, 0), lambda kept, s: F.when(clear(kept, s), F.array_append(kept, s)).otherwise(kept))
    return F.array_sort(F.transform(chosen, lambda s: F.struct(s["first"].alias("first"), s["last"].alias("last"), s["label"].alias("label"), s["cover"].alias("cover"))))


def license_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each row of `docs`: doc_id, n_words, base (the start words of all phrase places with their
    labels) and spans (first word, last word, label, coverage) of the notices, and score: the best coverage of an
    accepted span or phrase, or half of what the best other band covers.

    Words are runs of ASCII letters and digits (A-Z lower-cased) and of all other non-ASCII characters.  Null
    and wordless texts have no words and no spans.  Ids should be unique; rows that repeat an id, null
    included, are told apart inside and each gets its own row.  Other columns are ignored.
    """
    known = docs.sparkSession.createDataFrame([(k, label, phrase, len(words)) for k, label, phrase, words in templates()], "template int, label string, phrase boolean, size int")
    dealt = votes(docs, id_col, text_col).repartition("row")  # by text: all that follows keeps to it
    dealt = dealt.join(F.broadcast(known), "template", "left").withColumn("diagonal", F.col("at") - F.col("place"))
    near = Window.partitionBy("row", "template").orderBy("diagonal")
    fresh = F.when((F.col("diagonal") - F.lag("diagonal").over(near) <= F.when(F.col("phrase"), 0).otherwise(NEIGHBOURS)), 0).otherwise(1)
    bands = dealt.withColumn("fresh", fresh).withColumn("band", F.sum("fresh").over(near.rowsBetween(Window.unboundedPreceding, 0)))
    bands = bands.groupBy("row", "template", "label", "phrase", "size", "band").agg(
        F.first("doc_id").alias("doc_id"), F.max("n_words").alias("n_words"), F.size(F.collect_set("place")).alias("places"), F.min("diagonal").alias("diagonal"), F.sort_array(F.collect_list(F.struct("at", "place"))).alias("hits")
    )
    whole = F.col("phrase") & (F.col("places") == F.col("size") - PAIR + 1)
    bands = bands.withColumn("found", F.when(~F.col("phrase"), _aligned(F.col("hits"))))
    cover = F.coalesce(F.col("found.words") / F.col("size"), F.lit(0.0))
    dense = F.col("found.words") / (F.col("found.last") - F.col("found.first"))
    good = ~F.col("phrase") & (cover >= COVER) & (dense >= DENSE)
    base = F.collect_list(F.when(whole, F.struct(F.col("diagonal").cast("long").alias("word"), "label")))
    spans = F.collect_list(F.when(good, F.struct("label", F.col("found.first").cast("long").alias("first"), F.col("found.last").cast("long").alias("last"), F.least(cover, F.lit(1.0)).alias("cover"), dense.alias("dense"))))
    rest = F.when(F.col("phrase"), F.col("places") / (F.col("size") - PAIR + 1)).otherwise(F.least(cover, F.lit(1.0))) / 2
    best = F.max(F.when(whole, F.lit(1.0)).when(good, F.least(cover, F.lit(1.0))).otherwise(F.coalesce(rest, F.lit(0.0))))
    return bands.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.max("n_words").alias("n_words"), base.alias("base"), _apart(spans).alias("spans"), best.alias("score")).drop("row")


def digest(found: DataFrame) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score."""
    own, places = F.transform("base", lambda x: x["label"]), F.transform("base", lambda x: x["word"])
    named = lambda x: F.array_join(F.array_sort(F.array_distinct(x)), ",")
    return found.select(
        "doc_id", "n_words", F.size("base").cast("long").alias("n_base"), F.array_min(places).alias("first_word"), F.array_max(places).alias("last_word"),
        named(own).alias("base_labels"), named(F.concat(own, F.transform("spans", lambda x: x["label"]))).alias("labels"), F.coalesce("score", F.lit(0.0)).alias("score"),
    )
