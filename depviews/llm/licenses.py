"""License scan by diagonal voting.

Every run of k words of a document is hashed; a Spark join with the positions
of the same hashes in license templates gives votes. A vote's diagonal is its
place in the document minus its place in the template: a copied notice votes
for one diagonal, an edited one for neighbours. Votes are summed by diagonal,
diagonals at most `drift` apart are merged, and a merged run is verified word by word: of
the template's words at least `share` must stand at their place on one of
the run's diagonals, within a span at most `stretch` times as long as the template. Votes carry the
words from their place on, 96 at most (a span of any template is shorter), so the texts
are not needed again.

Base labels are places where a phrase's words stand consecutively. Null and
empty texts have no words, no labels and score 0. The score is 1 where a
phrase stands, else the largest verified share, 0 without one. Repeated rows count as rows of their own: votes
carry a row's doc_id and its text's hash, so equal rows share their labels.
Templates are a fixed list of notices; their hashes are broadcast (kilobytes).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from depviews.llm.common import alnum_words, gram_hashes, hashed, slices, table, utf8

#: Words of a k-gram; words that a vote carries at most.
K, LONGEST = 3, 96
#: Phrase and label.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: The openings of public license notices.
TEMPLATES = {
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0",
    "apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    "bsd-conditions": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "cc-by-4.0-notice": "This work is licensed under a Creative Commons Attribution 4.0 International License",
    "cc-by-nc-4.0-notice": "Licensed under CC BY-NC 4.0",
    "gpl-3.0-notice": "This work is licensed under the GNU General Public License, version 3",
    "gpl-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
    "isc-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mit-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction",
    "mit-notice": "Released under the MIT License",
    "mpl-2.0-header": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "unlicense": "This is free and unencumbered software released into the public domain.",
}


def template_rows() -> list[tuple[int, str, int, list[str]]]:
    """(hash, template, position, template words) of every k-gram."""
    out = []
    for name, text in TEMPLATES.items():
        words = alnum_words(text.encode())
        grams = gram_hashes(hashed(words), K).view("int64").tolist()
        out += [(h, name, i, [w.decode() for w in words]) for i, h in enumerate(grams)]
    return out


def _grams(batches):
    import numpy as np
    import pyarrow as pa

    known = np.array(sorted({r[0] for r in template_rows()}), np.int64)
    for batch in batches:
        for b in slices(batch, "text"):
            words = [alnum_words(t) for t in utf8(b, "text")]
            every, at, grams, tails = hashed([w for x in words for w in x]), 0, [], []
            for x in words:
                h = gram_hashes(every[at : at + len(x)], K).view(np.int64)
                at += len(x)
                grams.append(h)
                tail = [b""] * len(h)
                hits = np.flatnonzero(np.isin(h, known)).tolist()
                for i in hits:
                    tail[i] = b" ".join(x[i : i + LONGEST])
                tails += tail
            ends = np.cumsum([0, *map(len, grams)]).astype(np.int32)
            flat = np.concatenate(grams) if grams else np.zeros(0, np.int64)
            text = pa.array(tails, pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("tag"), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat)), pa.ListArray.from_arrays(pa.array(ends), text)], names=["doc_id", "tag", "grams", "tails"])


def _phrases(batches):
    import pyarrow as pa

    wanted = [(tuple(p.encode().split()), label) for p, label in PHRASES.items()]
    firsts = {p[0] for p, _ in wanted}
    for batch in batches:
        for b in slices(batch, "text"):
            cols = [[] for _ in range(5)]
            for data in utf8(b, "text"):
                words = alnum_words(data)
                n, labels, at = 0, set(), []
                if not firsts.isdisjoint(words):
                    for p, label in wanted:
                        i = -1
                        while True:
                            try:
                                i = words.index(p[0], i + 1)
                            except ValueError:
                                break
                            if tuple(words[i : i + len(p)]) == p:
                                n += 1
                                labels.add(label)
                                at.append(i)
                for c, v in zip(cols, (len(words), n, min(at, default=None), max(at, default=None), sorted(labels))):
                    c.append(v)
            kinds = [pa.int64()] * 4 + [pa.list_(pa.string())]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("tag"), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["doc_id", "tag", "n_words", "n_base", "first_word", "last_word", "base"])


def notices(docs: DataFrame, share: float = 0.75, stretch: float = 1.5, drift: int = 4) -> DataFrame:
    """doc_id, tag, template, first, last (words), share: verified template matches. Expects doc_id, tag, text."""
    spark = docs.sparkSession
    templates = spark.createDataFrame(template_rows(), "t_hash long, template string, t_at int, t_list array<string>")
    grams = docs.mapInArrow(_grams, "doc_id long, tag long, grams array<long>, tails array<string>")
    grams = grams.select("doc_id", "tag", F.posexplode(F.arrays_zip("grams", "tails")).alias("at", "g")).select("doc_id", "tag", "at", "g.grams", "g.tails")
    votes = grams.join(F.broadcast(templates), F.col("grams") == F.col("t_hash")).withColumn("diagonal", F.col("at") - F.col("t_at"))
    line = votes.groupBy("doc_id", "tag", "template", "diagonal").agg(F.min_by("tails", "at").alias("heard"), F.first("t_list").alias("t_list"), F.min("at").alias("first"), F.max("at").alias("last"))
    by = Window.partitionBy("doc_id", "tag", "template").orderBy("diagonal")
    far = F.coalesce(F.col("diagonal") - F.lag("diagonal").over(by) > drift, F.lit(True))
    line = line.withColumn("run", F.sum(far.cast("int")).over(by))
    runs = line.groupBy("doc_id", "tag", "template", "run").agg(
        F.min_by("heard", "first").alias("heard"), F.first("t_list").alias("t_list"),
        F.collect_set("diagonal").alias("diagonals"), F.min("first").alias("first"), (F.max("last") + K - 1).alias("last"),
    )
    n = F.size("t_list")
    runs = runs.where(F.col("last") - F.col("first") + 1 <= n * stretch)
    runs = runs.withColumn("words", F.split("heard", " "))  # from `first` on
    there = lambda i: F.exists("diagonals", lambda d: F.when(i + d >= F.col("first"), F.get("words", i + d - F.col("first"))) == F.get("t_list", i))
    runs = runs.withColumn("share", F.size(F.filter(F.sequence(F.lit(0), n - 1), there)) / n)
    return runs.where(F.col("share") >= share).select("doc_id", "tag", "template", "first", "last", "share")


def scan(docs: DataFrame) -> DataFrame:
    """One row a document: words, base places and labels, all labels, score. Expects doc_id and text."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("tag"), F.col("text").cast("string").alias("text"))
    found = notices(own).groupBy(F.col("doc_id").alias("d"), F.col("tag").alias("t")).agg(F.collect_set("template").alias("templates"), F.max("share").alias("best"))
    schema = "doc_id long, tag long, n_words long, n_base long, first_word long, last_word long, base array<string>"
    out = own.mapInArrow(_phrases, schema).join(found, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("tag") == F.col("t")), "left")
    every = F.array_sort(F.array_distinct(F.concat("base", F.coalesce("templates", F.array().cast("array<string>")))))
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base", ",").alias("base_labels"), F.array_join(every, ",").alias("labels"), F.when(F.col("n_base") > 0, F.lit(1.0)).otherwise(F.coalesce("best", F.lit(0.0))).alias("score"))


def op4(spark, sf_dir: str) -> DataFrame:
    """License labels of every document."""
    return scan(table(spark, sf_dir, "documents"))
