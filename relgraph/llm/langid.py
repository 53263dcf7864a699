"""Language identification by hyperdimensional profiles.

Each letter has a random vector of +1 and -1, made from its code point by a hash. A letter
window (words are limited by a mark of their own) binds its letters' vectors, each permuted by its
place, into one vector; a text is the bundle (the sum) of its windows' vectors, and a language's
prototype is the bundle of all its training texts. A text gets the language whose prototype has
the largest cosine with it.

Vectors of bundles are integers, so sums do not depend on the order of rows. A document's bundle
is a product of its window counts with the window vectors, one matrix product for some hundred
documents. Prototypes are summed by Spark: a task gives ``SIZE`` numbers a language it met. Languages are
compared ``LANGUAGES`` at a time, so a table with more of them is judged in several passes whose best answers meet by row.

Defined cases: a null text or one without letters is ``und`` with score 0, as is every text if
nothing could be learnt; null languages teach nothing; equal cosines go to the first language
in code-point order; rows are judged one by one, whole texts of any length, so repeated rows and further columns change
nothing; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import cut
from .textkit import Block, blocks, code_points, mix

SIZE = 1024
#: Languages whose prototypes, 8 * SIZE bytes each, are sent to tasks at a time.
LANGUAGES = 4096
UNKNOWN = "und"
ROWS, LETTERS = 256, 1 << 18
#: Distinct windows whose vectors are held at a time, 4 * SIZE bytes each.
WINDOWS = 1 << 13


@lru_cache(1)
def _lower() -> np.ndarray:
    """Lower-case letter of each code point, 0 for what is no letter."""
    t = np.zeros(0x110000, np.uint32)
    for c in range(0x110000):
        s = chr(c)
        if s.isalpha():
            t[c] = ord(s.lower()[0])
    return t


def letter_vectors(letters: np.ndarray, size: int = SIZE) -> np.ndarray:
    """A vector of +1 and -1 for each code point; 0 is the mark between words."""
    cells = np.arange(size // 64, dtype=np.uint64)[None, :]
    bits = mix(mix(letters.astype(np.uint64)[:, None] + np.uint64(0x1F3D)) + cells * np.uint64(0x9E3779B97F4A7C15))
    return np.unpackbits(bits.view(np.uint8), axis=1).astype(np.int8) * 2 - 1


def windows(block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Letters of the block (sorted), every window of three as a number in their base, its row, and letters a row."""
    points = np.frombuffer(block.data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
    ends = code_points(block.data)[block.starts]
    row = np.repeat(np.arange(block.rows), np.diff(ends))
    low = _lower()[points]
    letter = low > 0
    n_letters = np.bincount(row[letter], minlength=block.rows)
    keep = letter.copy()
    keep[1:] |= ~letter[1:] & letter[:-1] & (row[1:] == row[:-1])  # of several other characters one mark stays
    low, row = low[keep], row[keep]
    # each row starts with a mark, so that the first word is limited as the others are
    head = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]])) if len(row) else np.zeros(0, np.int64)
    low, row = np.insert(low, head, 0), np.insert(row, head, row[head] if len(row) else row)
    there = np.zeros(0x110000, bool)
    there[low] = True
    letters = np.flatnonzero(there)
    place = np.zeros(0x110000, np.int32)
    place[letters] = np.arange(len(letters))
    code, base = place[low].astype(np.int64), max(1, len(letters))
    inside = row[2:] == row[:-2] if len(row) > 2 else np.zeros(0, bool)
    grams = (code[:-2] * base + code[1:-1]) * base + code[2:] if len(row) > 2 else np.zeros(0, np.int64)
    return letters, grams[inside], (row[:-2] if len(row) > 2 else row[:0])[inside], n_letters


def window_vectors(letters: np.ndarray, grams: np.ndarray, size: int = SIZE) -> np.ndarray:
    """The bound vector of each window: letters permuted by a step for each place, then multiplied."""
    one, base = letter_vectors(letters, size), max(1, len(letters))
    a, b, c = grams // (base * base), grams // base % base, grams % base
    return (np.roll(one, 2, 1)[a] * np.roll(one, 1, 1)[b] * one[c]).astype(np.float32)


def bundle(letters: np.ndarray, grams: np.ndarray, row: np.ndarray, rows: int, size: int = SIZE) -> np.ndarray:
    """Sum of the window vectors of each row, ``WINDOWS`` distinct windows at a time: a text of very many letters needs no more memory."""
    out = np.zeros((rows, size))
    distinct, at = np.unique(grams, return_inverse=True)
    if len(distinct) > WINDOWS:
        order = np.argsort(at, kind="stable")
        at, row = at[order], row[order]
    for i in range(0, len(distinct), WINDOWS):
        some = distinct[i : i + WINDOWS]
        a, z = (0, len(at)) if len(distinct) <= WINDOWS else np.searchsorted(at, (i, i + len(some)))
        counts = np.bincount(row[a:z] * len(some) + (at[a:z] - i), minlength=rows * len(some)).reshape(rows, -1).astype(np.float32)
        out += counts @ window_vectors(letters, some, size)
    return out


def _groups(rows: int, row: np.ndarray) -> Iterator[tuple[int, int, int, int]]:
    """Row limits of pieces of a block, and the windows of each."""
    at = np.searchsorted(row, np.arange(rows + 1))
    i = 0
    while i < rows:
        j = min(rows, i + ROWS, max(i + 1, int(np.searchsorted(at, at[i] + LETTERS, "right")) - 1))
        yield i, j, at[i], at[j]
        i = j


def bundles(block: Block, size: int = SIZE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """First and last row, the rows' bundles, and their numbers of letters."""
    letters, grams, row, n_letters = windows(block)
    for i, j, a, z in _groups(block.rows, row):
        yield i, j, bundle(letters, grams[a:z], row[a:z] - i, j - i, size), n_letters[i:j]


def prototypes(learn: DataFrame, size: int = SIZE) -> tuple[list[str], np.ndarray]:
    """Languages in code-point order and their bundles, from all rows of ``learn`` (text, lang)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            names, which = np.unique(np.array(batch.column(1).to_pylist(), object).astype(str), return_inverse=True)
            for block in blocks(batch.column(0)):
                letters, grams, row, _ = windows(block)
                if not len(grams):
                    continue
                sums = bundle(letters, grams, which[block.first + row], len(names), size)
                for name, vector in zip(names.tolist(), np.rint(sums).astype(np.int64), strict=True):
                    total[name] = total[name] + vector if name in total else vector
        for name, vector in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([name] * size), pa.array(range(size), pa.int32()), pa.array(vector)], ["lang", "cell", "n"])

    parts = learn.select(F.col("text").cast("string"), F.col("lang").cast("string")).where("lang is not null").mapInArrow(run, "lang string, cell int, n long")
    sums = parts.groupBy("lang", "cell").agg(F.sum("n").alias("n")).toPandas()
    names = sorted(sums["lang"].unique(), key=lambda s: [ord(c) for c in s])
    out, place = np.zeros((len(names), size)), {x: i for i, x in enumerate(names)}
    out[[place[x] for x in sums["lang"]], sums["cell"].to_numpy(int)] = sums["n"].to_numpy(float)
    return names, out


def predict(docs: DataFrame, learnt: tuple[list[str], np.ndarray]) -> DataFrame:
    """(doc_id, lang_pred, score) of every row."""
    names, bundle = learnt
    if len(names) <= LANGUAGES:
        return _predict(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), learnt)
    rows = cut(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"), F.monotonically_increasing_id().alias("row")))
    every = None
    for at in range(0, len(names), LANGUAGES):
        part = _predict(rows.select(F.col("row").alias("doc_id"), "text"), (names[at : at + LANGUAGES], bundle[at : at + LANGUAGES])).withColumn("at", F.lit(-at))
        every = part if every is None else every.unionByName(part)
    best = every.groupBy(F.col("doc_id").alias("row")).agg(F.max(F.struct("score", "at", "lang_pred")).alias("best"))
    return rows.select("row", "doc_id").join(best, "row").select("doc_id", F.col("best.lang_pred").alias("lang_pred"), F.col("best.score").alias("score"))


def _predict(docs: DataFrame, learnt: tuple[list[str], np.ndarray]) -> DataFrame:
    names, bundle = learnt
    size = bundle.shape[1] if len(names) else SIZE
    unit = (bundle / np.maximum(np.linalg.norm(bundle, axis=1, keepdims=True), 1e-12)).T if len(names) else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in blocks(batch.column(1)):
                lang, score = np.full(block.rows, UNKNOWN, object), np.zeros(block.rows)
                for i, j, vectors, n in bundles(block, size) if unit is not None else ():
                    v = vectors.astype(np.float64)
                    cos = np.round(v @ unit / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12), 6)
                    best, some = cos.argmax(1), np.flatnonzero(n > 0)
                    for r in some:
                        lang[i + r], score[i + r] = names[best[r]], min(1.0, max(0.0, cos[r, best[r]]))
                ids = batch.column(0).slice(block.first, block.rows)
                yield pa.RecordBatch.from_arrays([ids, pa.array(lang.tolist(), pa.string()), pa.array(score)], ["doc_id", "lang_pred", "score"])

    return docs.mapInArrow(run, "doc_id long, lang_pred string, score double")
