"""License scan by diagonal voting.

Python turns every whole text into rolling hashes of three consecutive words; everything after
is Spark. All hashes are joined with the positions of the templates' hashes (a fixed table of
some hundred rows, broadcast). A hit votes for the diagonal "place in text minus place in template";
votes are counted by diagonal. A template that is a base phrase counts where one diagonal has all its votes, which is
exactly where its words stand consecutively.

Another template, a notice, may have words put in, left out or changed. Its diagonals within ``DRIFT`` words of one another
are merged, so a merged span lies near one place of the text and cannot grow along it. The span is verified by words: the share
of the notice's words that the text has, in matched triples, within ``DRIFT`` words of their place. The best of
neighbouring spans stays if that share is ``MIN_COVER`` or more, and labels the text.

Defined cases: a null or empty text has 0 words and no label; rows that repeat a doc_id are
judged one by one and returned as often; ties cannot arise, since labels are a sorted set and
places are smallest and largest, and of equally good neighbouring spans the first stays; very long texts pass in segments, and
their diagonals in tiles of ``TILE``; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .textkit import LOWER, Block, blocks, byte_class, ngrams

WORD = byte_class((0x30, 0x39), (0x61, 0x7A), (0x80, 0xFF))
K = 3
SEGMENT = 1 << 16
#: Bytes of text worked on at a time.
BLOCK = 1 << 19
MIN_COVER = 0.6
#: How many words a notice's parts may be shifted against each other.
DRIFT = 8
TILE = 4096
#: The base phrases and their labels.
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
#: Opening words of public license notices, and the labels they give.
NOTICES = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit",
    "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license": "apache-2",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license": "gpl",
    "this source code form is subject to the terms of the mozilla public license v 2 0": "mpl-2",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted": "isc",
    "this work is licensed under a creative commons attribution 4 0 international license": "cc-by",
    "this is free and unencumbered software released into the public domain": "unlicense",
    "released under the mit license": "mit",
    "licensed under cc by nc 4 0": "cc-by-nc",
    "licensed under the apache license version 2 0": "apache-2",
}
#: Joins once with every text, so that texts without a hit stay.
PRESENT = -1


def word_hashes(block: Block) -> tuple[np.ndarray, np.ndarray]:
    lower = Block(block.first, block.last, LOWER[block.data], block.starts)
    begin, end, row = lower.spans(WORD)
    return lower.hashes(lower.prefix(), begin, end), row


def _grams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for block in blocks(batch.column(2), BLOCK):
            words, row = word_hashes(block)
            keys, at = ngrams(words, row, K)
            first = np.searchsorted(row, np.arange(block.rows + 1))
            bounds = np.searchsorted(row[at], np.arange(block.rows + 1))
            which, begin, stop = [], [], []
            for r in range(block.rows):
                a, z = int(bounds[r]), int(bounds[r + 1])
                for s in range(a, z, SEGMENT) if z > a else (a,):
                    which.append(r)
                    begin.append(s)
                    stop.append(min(z, s + SEGMENT))
            offsets = np.concatenate([[0], np.cumsum(np.array(stop) - begin)])
            values = np.concatenate([keys[a:z] for a, z in zip(begin, stop, strict=True)]) if which else keys[:0]
            grams = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(values.view(np.int64)))
            which = np.array(which, np.int64)
            base = np.array(begin, np.int64) - bounds[which]
            part = batch.slice(block.first, block.rows)
            yield pa.RecordBatch.from_arrays(
                [part.column(0).take(pa.array(which)), part.column(1).take(pa.array(which)), pa.array((first[1:] - first[:-1])[which], pa.int64()), pa.array(base), grams],
                ["row", "doc_id", "n_words", "base", "grams"],
            )


def templates(spark: SparkSession, base: dict[str, str] | None = None, notices: dict[str, str] | None = None) -> tuple[DataFrame, DataFrame]:
    """Positions (gram, template, at) and the templates (template, label, is_base, size): fixed, small tables."""
    rows, names = [(PRESENT, PRESENT, 0)], []
    for kind, phrases in ((True, BASE if base is None else base), (False, NOTICES if notices is None else notices)):
        for phrase, label in phrases.items():
            raw = pa.array([phrase])
            words, row = next(word_hashes(b) for b in blocks(raw))
            keys, at = ngrams(words, row, K)
            if not 0 < len(keys) < 62:
                raise ValueError(f"a template has {K} to {K + 60} words: {phrase!r}")
            rows += [(int(k), len(names), int(p)) for k, p in zip(keys.view(np.int64), at, strict=True)]
            names.append((len(names), label, kind, len(keys)))
    return spark.createDataFrame(rows, "gram long, template int, at int"), spark.createDataFrame(names, "template int, label string, is_base boolean, size int")


def spans(docs: DataFrame, **phrases: dict[str, str]) -> DataFrame:
    """Verified spans (row, doc_id, template, label, is_base, first_word, last_word, cover); a row of template -1 for each document with its n_words."""
    places, names = templates(docs.sparkSession, **phrases)
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long"), F.col("text").cast("string"))
    cut = rows.mapInArrow(_grams, "row long, doc_id long, n_words long, base long, grams array<long>")
    each = cut.select("row", "doc_id", "n_words", "base", F.posexplode(F.when(F.col("base") == 0, F.concat("grams", F.array(F.lit(PRESENT).cast("long")))).otherwise(F.col("grams"))).alias("pos", "gram"))
    hits = each.join(F.broadcast(places), "gram").withColumn("place", F.col("base") + F.col("pos"))
    line = F.when(F.col("template") == PRESENT, F.lit(0).cast("long")).otherwise(F.col("place") - F.col("at"))
    votes = hits.withColumn("line", line).groupBy("row", "doc_id", "template", "line").agg(
        F.max("n_words").alias("n_words"), F.count("*").alias("votes"), F.bit_or(F.expr("shiftleft(1L, at)")).alias("mask"), F.min("place").alias("low"), F.max("place").alias("high")
    )
    named = votes.join(F.broadcast(names), "template", "left")
    base = F.coalesce("is_base", F.lit(True))  # also the row that every text has
    # diagonals near the border of a tile go to both tiles; a tile answers for its own
    own = F.floor(F.col("line") / TILE)
    tiles = F.when(base, F.array(own)).otherwise(F.array_distinct(F.array(F.floor((F.col("line") - 2 * DRIFT) / TILE), own, F.floor((F.col("line") + 2 * DRIFT) / TILE))))
    tiled = named.withColumn("tile", F.explode(tiles))
    near = Window.partitionBy("row", "doc_id", "template", "tile").orderBy("line").rangeBetween(-DRIFT, DRIFT)
    mask = F.when(base, F.col("mask")).otherwise(F.bit_or("mask").over(near))
    tiled = tiled.withColumns({"all": mask, "from": F.min("low").over(near), "to": F.max("high").over(near)})
    # a triple stands for three words: the words that some matched triple holds
    words = F.bit_count(F.col("all").bitwiseOR(F.shiftleft("all", 1)).bitwiseOR(F.shiftleft("all", 2)))
    tiled = tiled.withColumn("cover", F.when(F.col("template") == PRESENT, 0.0).otherwise(words / (F.col("size") + K - 1)))
    rank = F.struct("cover", -F.col("line"))
    tiled = tiled.withColumn("best", base | (rank == F.max(rank).over(near))).where(own == F.col("tile"))
    whole = F.col("is_base") & (F.col("votes") == F.col("size"))
    enough = ~F.col("is_base") & F.col("best") & (F.col("cover") >= MIN_COVER)
    seen = F.col("template") != PRESENT
    return tiled.where(~seen | whole | enough).select(
        "row", "doc_id", "template", "n_words", "label", "is_base", F.when(seen, F.when(F.col("is_base"), F.col("line")).otherwise(F.col("from"))).alias("first_word"),
        F.when(seen, F.when(F.col("is_base"), F.col("high")).otherwise(F.col("to")) + K - 1).alias("last_word"), "cover",
    )


def scan(docs: DataFrame, **phrases: dict[str, str]) -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score) of every row."""
    base = F.col("is_base")
    names = lambda of: F.array_join(F.sort_array(F.collect_set(of)), ",")  # noqa: E731  at most one of each label
    return (
        spans(docs, **phrases)
        .groupBy("row", "doc_id")
        .agg(
            F.max("n_words").alias("n_words"), F.count(F.when(base, 1)).alias("n_base"), F.min(F.when(base, F.col("first_word"))).alias("first_word"),
            F.max(F.when(base, F.col("first_word"))).alias("last_word"), names(F.when(base, F.col("label"))).alias("base_labels"), names("label").alias("labels"), F.max("cover").alias("score"),
        )
        .drop("row")
    )
