"""Licence scan by diagonal voting, in DataFrame functions alone.

Every rolling pair of a text's words is hashed and joined with the positions of the licence templates (a broadcast of a few hundred
constant rows). A hit says: template position ``t`` may lie at word ``p``; the words themselves are compared at once (and the third word
too, where the template has one). Hits of one template on the same diagonal ``p - t`` are votes for the same copy of it. Neighbouring
diagonals (inserted or lost words) are merged; a merged span is verified by its length and by how many different positions of the
template voted in it, so that a few words which a text repeats stay one vote each. A short phrase is a template with one position, so every hit of it is a place.

One pass over the texts: each row sends one marker and its verified hits to the aggregation, never its words.

Defined results: a null or empty text has no words, no labels and score 0; repeated rows are judged each on its own; an empty table
gives no rows; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: The phrases that always count, and openings of licence texts, lower case, words only.
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
OPENINGS = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit",
    "licensed under the apache license version 2 0": "apache",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license": "gpl",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted": "isc",
    "this source code form is subject to the terms of the mozilla public license v 2 0": "mpl",
    "licensed under cc by 4 0": "cc-by",
    "licensed under cc by sa 4 0": "cc-by-sa",
    "licensed under cc by nc 4 0": "cc-by-nc",
    "licensed under cc by nc nd 4 0": "cc-by-nc-nd",
}
_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"  # A-Z are word characters here; words become lower case one by one
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def template_rows(spark, phrases: dict[str, str], openings: dict[str, str]) -> DataFrame:
    """One row for each pair position of the templates: label, length, position, the words there, whether it is a phrase."""
    rows = []
    for k, (text, label, base) in enumerate([*((t, x, True) for t, x in phrases.items()), *((t, x, False) for t, x in openings.items())]):
        words = text.split()
        if len(words) > 64:
            raise ValueError("a template has 64 words at most: the positions that voted are the bits of a number")
        for i in range(len(words) - 1 if len(words) == 2 else len(words) - 2):
            places = len(words) - 1 if len(words) == 2 else len(words) - 2
            rows.append((k, label, base, len(words), places, i, words[i], words[i + 1], words[i + 2] if len(words) > 2 else None))
    names = "tid int, label string, base boolean, t_len int, places int, t_pos int, t0 string, t1 string, t2 string"
    return spark.createDataFrame(rows, names).withColumn("t_hash", F.xxhash64("t0", "t1"))


def _ascii_lower(c: Column) -> Column:
    return F.translate(c, _UPPER, _LOWER)


def scan(docs: DataFrame, phrases: dict[str, str] = PHRASES, openings: dict[str, str] = OPENINGS, max_shift: int = 3, min_share: float = 0.6) -> DataFrame:
    """For each document: doc_id, n_words, finds (label, base, start, end, score; words, end exclusive), sorted by start."""
    templates = F.broadcast(template_rows(docs.sparkSession, phrases, openings))
    words = F.regexp_extract_all(F.coalesce(F.col("text"), F.lit("")), F.lit(_WORD), F.lit(0))
    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("rid"), words.alias("words"))
    rows = rows.select("doc_id", "rid", "words", F.explode(F.sequence(F.lit(-1), F.size("words") - 1)).alias("pos"))  # -1: the row's marker
    w0, w1, w2 = (F.get("words", F.col("pos") + k) for k in range(3))
    rows = rows.withColumn("hash", F.xxhash64(F.lower(w0), F.lower(w1)))
    same = (_ascii_lower(w0) == F.col("t0")) & (_ascii_lower(w1) == F.col("t1"))
    same = same & (F.col("t2").isNull() | (_ascii_lower(w2) == F.col("t2")))
    agree = F.when(same, True).otherwise(False)  # one value, so that it is looked at after the hash and isn't a join key of its own
    hits = rows.join(templates, (F.col("hash") == F.col("t_hash")) & (F.col("pos") >= 0) & agree, "left")
    hits = hits.filter((F.col("pos") < 0) | F.col("tid").isNotNull())
    hits = hits.withColumn("n", F.when(F.col("pos") < 0, F.size("words"))).select(
        "rid", "doc_id", "n", "pos", "tid", "label", "base", "t_len", "places", "t_pos", (F.col("pos") - F.col("t_pos")).alias("diagonal")
    )
    template = ("tid", "label", "base", "t_len", "places")
    votes = hits.groupBy("rid", "doc_id", *template, "diagonal").agg(
        F.max("n").alias("n"), F.bit_or(F.expr("shiftleft(1L, t_pos)")).alias("votes"), F.min("pos").alias("first"), F.max("pos").alias("last")
    )
    along = Window.partitionBy("rid", "tid").orderBy("diagonal")
    far = (F.col("diagonal") - F.lag("diagonal").over(along) > F.lit(max_shift)) | F.col("base")
    votes = votes.withColumn("cut", F.coalesce(far, F.lit(True)).cast("int"))
    votes = votes.withColumn("part", F.sum("cut").over(along.rowsBetween(Window.unboundedPreceding, 0)))
    spans = votes.groupBy("rid", "doc_id", *template, "part").agg(
        F.max("n").alias("n"), F.bit_count(F.bit_or("votes")).alias("votes"), F.min("first").alias("start"), F.max("last").alias("last")
    )
    share = F.least(F.col("votes") / F.col("places"), F.lit(1.0))
    end = F.least(F.col("last") + F.when(F.col("t_len") > 2, 3).otherwise(2), F.col("start") + F.col("t_len") + max_shift * 4)
    fits = (share >= min_share) & (F.col("last") - F.col("start") < F.col("t_len") * 1.5)
    find = F.when(
        F.col("tid").isNotNull() & fits,
        F.struct(F.col("start").cast("long").alias("start"), end.cast("long").alias("end"), "label", "base", share.alias("score")),
    )
    out = spans.groupBy("rid", "doc_id").agg(F.max("n").cast("long").alias("n_words"), F.array_sort(F.collect_list(find)).alias("finds"))
    return out.drop("rid")


def digest(found: DataFrame) -> DataFrame:
    """Counts and labels of the finds, one row for each document."""
    base = F.filter("finds", lambda x: x["base"])
    names = lambda x: F.array_join(F.array_sort(F.array_distinct(F.transform(x, lambda f: f["label"]))), ",")
    starts = F.transform(base, lambda f: f["start"])
    return found.select(
        "doc_id", "n_words", F.size(base).cast("long").alias("n_base"), F.array_min(starts).alias("first_word"), F.array_max(starts).alias("last_word"),
        names(base).alias("base_labels"), names(F.col("finds")).alias("labels"),
        F.coalesce(F.array_max(F.transform("finds", lambda f: f["score"])), F.lit(0.0)).alias("score"),
    )
