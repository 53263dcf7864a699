"""Quality rules by repetition coverage.

Rolling hashes of word windows of several lengths mark the windows that a text repeats; the
rule measures the share of word characters that such windows cover, and the share that stands
in repeated lines. All in numpy over blocks of whole texts, one pass, no shuffle.

Defined cases: a null or empty text has no words and fails the base rule; every row is judged
on its own, so repeated rows, ties and very long texts need no care, and the input's other
columns never reach the measures.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textkit import NOT_SPACE, Block, blocks, byte_class, code_points, in_row, later_copies, ngrams, prefix_count, repeated

SYMBOLS = byte_class(*((ord(c), ord(c)) for c in "#*$%&|<>"))
#: Window length: the largest share of word characters that repeated windows may cover.
MAX_COVERED = {5: 0.50, 6: 0.48, 7: 0.46, 8: 0.44, 9: 0.42, 10: 0.40}
#: Largest share of word characters in lines equal to an earlier line.
MAX_LINES = 0.30
MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
COLUMNS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, dup_line_chars long, " + ", ".join(
    f"dup_{n}gram_chars long" for n in MAX_COVERED
)


def _covered(keys: np.ndarray, at: np.ndarray, n: int, size: int) -> np.ndarray:
    """Words inside a window whose key occurs at least twice."""
    hit = at[repeated(keys)]
    step = np.zeros(size + 1, np.int64)
    np.add.at(step, hit, 1)
    np.subtract.at(step, hit + n, 1)
    return np.cumsum(step[:-1]) > 0


def measure(block: Block, lengths: tuple[int, ...] = tuple(MAX_COVERED)) -> dict[str, np.ndarray]:
    """The counts of every row of a block."""
    rows, prefix, points = block.rows, block.prefix(), code_points(block.data)
    begin, end, row = block.spans(NOT_SPACE)
    words, chars = block.hashes(prefix, begin, end), points[end] - points[begin]

    def per_row(of: np.ndarray, weights: np.ndarray | None = None) -> np.ndarray:
        return np.bincount(of, weights, rows).astype(np.int64)

    symbols = prefix_count(SYMBOLS[block.data])
    out = {"n_words": per_row(row), "word_chars": per_row(row, chars), "n_symbols": symbols[block.starts[1:]] - symbols[block.starts[:-1]]}
    l_begin, l_end, l_row = block.lines()
    first, last = np.searchsorted(begin, l_begin), np.searchsorted(begin, l_end)
    full = last > first
    again = np.zeros(len(l_row), bool)
    again[full] = later_copies(in_row(block.hashes(prefix, l_begin[full], l_end[full]), l_row[full]))
    sums = np.concatenate([[0], np.cumsum(chars)])
    out["n_dup_lines"] = per_row(l_row[again])
    for n in (3, *lengths):
        keys, at = ngrams(words, row, n)
        inside = _covered(in_row(keys, row[at]), at, n, len(words))
        if n == 3:
            out["n_repeat_words"] = per_row(row[inside])
            out["dup_line_chars"] = per_row(l_row[again], (sums[last] - sums[first])[again])
        else:
            out[f"dup_{n}gram_chars"] = per_row(row[inside], chars[inside])
    return out


def measure_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """doc_id and text in, doc_id and the counts out."""
    for batch in batches:
        text = batch.column(1)
        for block in blocks(text):
            counts = measure(block)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(block.first, block.rows), *(pa.array(v, pa.int64()) for v in counts.values())], ["doc_id", *counts]
            )


def repetition(docs: DataFrame) -> DataFrame:
    """doc_id with every count of :func:`measure`, one row for each row of ``docs``."""
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(measure_batches, f"doc_id long, {COLUMNS}")


def _verdicts(m: DataFrame) -> DataFrame:
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    fine = F.col("dup_line_chars") <= MAX_LINES * F.col("word_chars")
    for n, most in MAX_COVERED.items():
        fine &= F.col(f"dup_{n}gram_chars") <= most * F.col("word_chars")
    return m.withColumn("base_failed", failed).withColumn("kept", ~failed & fine)


def rate(docs: DataFrame) -> DataFrame:
    """The measures of :func:`repetition` with base_failed and the verdict ``kept``."""
    return _verdicts(repetition(docs))


def filter_documents(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that pass, unchanged; texts pass through Arrow once and are not shuffled."""
    fields = docs.columns

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in blocks(batch.column(fields.index("text"))):
                m = measure(block)
                bad = (m["n_words"] < MIN_WORDS) | (100 * m["n_repeat_words"] > MAX_REPEAT_PERCENT * m["n_words"])
                bad |= m["dup_line_chars"] > MAX_LINES * m["word_chars"]
                for n, most in MAX_COVERED.items():
                    bad |= m[f"dup_{n}gram_chars"] > most * m["word_chars"]
                yield batch.slice(block.first, block.rows).filter(pa.array(~bad))

    return docs.mapInArrow(keep, docs.schema)
