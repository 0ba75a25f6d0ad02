"""License notices in texts, by votes of word k-grams on diagonals.

Every run of three words of every text is hashed and joined to the places of the same run in the templates. A match
votes for the template's offset in the text (the diagonal). A fixed phrase stands where all its runs vote for one
diagonal. For longer templates neighbouring diagonals are merged, since words left out or put in move the rest of a
notice along, and a span is verified by the share of the template's runs that it holds.

DataFrame functions only. The template table is fixed and small, so it is broadcast; what is shuffled afterwards is a
row a document and the matches.

Defined results: a null or empty text has no words, no labels and score 0; ids may be null or repeated (a row stands
for itself, rows alike in id and text get equal results); other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import plain_words, row_key, text_of

K = 3
#: Phrases and their labels.
PHRASES = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))
#: Passages of public license texts and of the notices that name them.
TEMPLATES = (
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software"),
    ("mit", "released under the terms of the MIT license"),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer"),
    ("apache-2", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("gpl", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version"),
    ("gpl", "This work is licensed under the GNU General Public License, version 3"),
    ("lgpl", "under the terms of the GNU Lesser General Public License"),
    ("mpl-2", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at"),
    ("unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software"),
    ("zlib", "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("cc-by-nc", "This work is licensed under a Creative Commons Attribution NonCommercial 4.0 International License"),
    ("cc0", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work"),
)
#: Least share of a template's runs that a span must hold, and how far words may have moved.
LEAST, DRIFT = 0.7, 6


def _words(text: str) -> list[str]:
    return re.findall(r"[a-z0-9]+", text.lower())


def template_table(spark: SparkSession) -> DataFrame:
    """A row per run of K words of each phrase and template: tid, label, base, n runs, tpos and the words' hash."""
    rows = []
    for tid, (base, label, text) in enumerate([(True, b, a) for a, b in PHRASES] + [(False, a, b) for a, b in TEMPLATES]):
        w = _words(text)
        rows += [(tid, label, base, len(w) - K + 1, i, *w[i : i + K]) for i in range(len(w) - K + 1)]
    columns = "tid int, label string, base boolean, n_runs int, tpos int, " + ", ".join(f"w{k} string" for k in range(K))
    return spark.createDataFrame(rows, columns).withColumn("h", F.xxhash64(*[F.col(f"w{k}") for k in range(K)])).drop(*[f"w{k}" for k in range(K)])


def license_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row per document (key, doc_id, n_words, copies) and span (tid, label, base, first, last, share, verified); one without a template where it has none."""
    df = docs.select(docs[id_col].alias("doc_id"), row_key(docs[id_col], text_of(docs, text_col)).alias("key"), plain_words(text_of(docs, text_col)).alias("_w"))
    runs = F.transform("_w", lambda x, i: F.xxhash64(*[F.get(F.col("_w"), i + k) for k in range(K)]))
    df = df.select("doc_id", "key", F.size("_w").cast("bigint").alias("n_words"), runs.alias("_r"))
    hits = df.select("doc_id", "key", "n_words", F.posexplode_outer("_r").alias("pos", "h"))
    hits = hits.join(F.broadcast(template_table(docs.sparkSession)), "h", "left").where(F.col("tid").isNotNull() | F.col("pos").isNull() | (F.col("pos") == 0))
    # a text without a match on its first run keeps one row without a template, so every document has a row
    lines = hits.groupBy("doc_id", "key", "n_words", "tid", "label", "base", "n_runs", (F.col("pos") - F.col("tpos")).alias("diagonal")).agg(
        F.min("tpos").alias("low"), F.max("tpos").alias("high"), F.collect_set("tpos").alias("seen"), F.count(F.lit(1)).alias("n")
    )
    # rows alike in id and text meet in one group; each voted once
    lines = lines.withColumn("copies", (F.col("n") / F.greatest(F.size("seen"), F.lit(1))).cast("int"))
    w = Window.partitionBy("key", "tid").orderBy("diagonal")
    far = F.col("tid").isNull() | F.col("base") | (F.col("diagonal") - F.lag("diagonal", 1, -(10**9)).over(w) > DRIFT)
    lines = lines.withColumn("part", F.sum(far.cast("int")).over(w))
    spans = lines.groupBy("doc_id", "key", "n_words", "tid", "label", "base", "n_runs", "part").agg(
        F.min(F.col("diagonal") + F.col("low")).alias("first"),
        F.max(F.col("diagonal") + F.col("high") + K).alias("last"),
        F.size(F.array_distinct(F.flatten(F.collect_list("seen")))).alias("held"),
        F.max("copies").alias("copies"),
    )
    spans = spans.withColumn("share", F.col("held") / F.col("n_runs"))
    return spans.withColumn("verified", F.coalesce(F.col("share") >= F.when(F.col("base"), 1.0).otherwise(LEAST), F.lit(False)))


def license_scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row per document: words, places of the fixed phrases, labels by phrase and by all spans, and the best share."""
    spans = license_spans(docs, id_col, text_col)
    of = lambda c, *where: F.when(F.col("verified") & (F.col("base") if where else F.lit(True)), F.col(c))
    labels = lambda c: F.array_join(F.array_sort(F.collect_set(c)), ",")
    found = spans.groupBy("doc_id", "key", "n_words").agg(
        F.count(of("tid", "base")).alias("n_base"),
        F.min(of("first", "base")).cast("bigint").alias("first_word"),
        F.max(of("first", "base")).cast("bigint").alias("last_word"),
        labels(of("label", "base")).alias("base_labels"),
        labels(of("label")).alias("labels"),
        F.coalesce(F.max(of("share")), F.lit(0.0)).alias("score"),
        F.max("copies").alias("copies"),
    )
    return found.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("_copy")
    ).drop("_copy")
