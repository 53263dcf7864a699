"""Pack token sequences by bulk-synchronous best fit.

Texts become token ids and a closing id; longer documents are cut into full pieces, the shorter
one first. Pieces of one length are alike, and so are sequences with one gap left, so the state of the
packing is a table of runs: (length, first rank, number) of pieces not placed, (gap, first sequence, number) of open
sequences. It has at most ``SIZE`` lengths however large the corpus.

A superstep is one Spark job over the runs:

1. range-sort: runs are dealt out by ranges of length and gap, each sorted from the largest;
2. sweep: a task walks down its range and gives every length its successor, the smallest gap of the range that
   holds it; several lengths that want one gap are served by rank, the longest first, so no two meet in a place;
3. gaps are updated, and what a range leaves over, lengths without a gap and gaps without a length, meets in one more
   sweep over those left-over runs;
4. for lengths above the largest gap new sequences are opened for the next superstep: one for each piece of more than
   half a sequence, else as many as the tokens of those pieces need at least.

Pieces of one length fill a sequence before the next one, as best fit does. Supersteps end when no piece is
left, after some five to ten of them. What they decide is a list of intervals (length, rank, sequence, offset).

A piece's rank is the number of pieces of its length that earlier tasks wrote plus its own turn inside its
task, so rows are placed by one join with counts, and nothing is sorted. Texts are read once and never shuffled.

Ids are those of the JSON form of the vocabulary, added tokens included. Texts that hold the string of an added token are
encoded by it; all others by the rank file of the same vocabulary, which is faster and knows no
added tokens. Each task first compares both on ``PROBES`` and on the first text of each batch, and raises if they differ.

Defined cases: a null or empty text is the closing id alone; a very long text is encoded whole and cut; ties of length
are ordered by task and turn; rows that repeat are packed as often as they occur; an empty
table gives no rows; rows without doc_id are packed as well; further columns are ignored.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator
from functools import lru_cache
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..plans.storage import cut, drop

SIZE = 1024
END_ID = 2
VOCABULARY = "byte_bpe_50k.json"
#: The rank file of the same vocabulary.
RANKS = "byte_bpe_50k.tiktoken"
#: Texts of few characters on which both forms must agree before a task uses the rank file.
PROBES = ("It's 12 o'clock, we'll\n\n see:  naïve café \t漢字😀 ", "x" * 40 + "  \r\n 3.14e-5 {}[]()")
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
PARTS = f"task int, turn long, {PIECES}"
RUNS = "kind int, value long, first long, n long, seq long, each long, gap long"
ITEM, GAP, PLACED, COUNT = 1, 0, 2, 3
#: Ranges of length that are swept side by side.
SPANS = 8
#: Counts of (length, task) that may be broadcast, about 40 bytes each.
BROADCAST_COUNTS = 500_000


class Encoder:
    """Token ids of texts, as the JSON form of a vocabulary gives them."""

    def __init__(self, vocabulary: str, ranks: str | None):
        from relgraph import _tokenizer_assets
        from tokenizers import Tokenizer

        place = lambda name: name if "/" in name else _tokenizer_assets.path(name)
        self.json = Tokenizer.from_file(place(vocabulary))
        self.added = [t.content for t in self.json.get_added_tokens_decoder().values()]
        self.fast = None
        if ranks is not None:
            import tiktoken

            with open(place(ranks), "rb") as file:
                table = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, file)}
            self.fast = tiktoken.Encoding("byte-bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})
            for probe in PROBES:
                self.compare(probe)

    def by_json(self, text: str) -> np.ndarray:
        return np.array(self.json.encode(text, add_special_tokens=False).ids, "<u4")

    def plain(self, text: str) -> bool:
        return self.fast is not None and not any(t in text for t in self.added)

    def compare(self, text: str) -> None:
        if self.plain(text) and not np.array_equal(self.by_json(text), self.encode(text)):
            raise ValueError("the rank file gives other ids than the JSON form of the vocabulary")

    def encode(self, text: str) -> np.ndarray:
        return self.fast.encode_to_numpy(text, disallowed_special=()).astype("<u4") if self.plain(text) else self.by_json(text)


@lru_cache(2)
def encoder(vocabulary: str = VOCABULARY, ranks: str | None = RANKS) -> Encoder:
    return Encoder(vocabulary, ranks)


def pieces(docs: DataFrame, size: int = SIZE, vocabulary: str = VOCABULARY, ranks: str | None = RANKS, end_id: int = END_ID) -> DataFrame:
    """Every document's pieces: (task, turn, doc_id, piece, start, length, ids_crc32).

    ``turn`` counts the pieces of one length inside a task. Write the result once: the numbers of a task belong to one attempt."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, met = encoder(vocabulary, ranks), np.zeros(size + 1, np.int64)
        for batch in batches:
            out: list[list[int]] = [[], [], [], [], []]
            for at, text in enumerate(batch.column(2)):
                text = text.as_py() or ""
                if not at:
                    bpe.compare(text[:2000])
                ids = np.append(bpe.encode(text), np.uint32(end_id)).astype("<u4")
                start, k = 0, 0
                while start < len(ids):
                    stop = start + ((len(ids) - start - 1) % size + 1 if k == 0 else size)
                    for column, value in zip(out, (at, k, start, stop - start, zlib.crc32(ids[start:stop].tobytes())), strict=True):
                        column.append(value)
                    start, k = stop, k + 1
            length, turn = np.array(out[3], np.int64), np.zeros(len(out[3]), np.int64)
            order = np.argsort(length, kind="stable")
            some, head, many = np.unique(length[order], return_index=True, return_counts=True)
            turn[order] = np.arange(len(order)) - np.repeat(head, many) + np.repeat(met[some], many)
            met[some] += many
            kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64())
            rest = [pa.array(c, t) for c, t in zip(out[1:], kinds, strict=True)]
            at = pa.array(out[0], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(at), pa.array(turn), batch.column(1).take(at), *rest], ["task", "turn", "doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.spark_partition_id().alias("task"), F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, PARTS)


def sweep(rows: list[tuple[int, int, int, int]], least: int = 1) -> tuple[list[tuple], list[tuple], list[tuple]]:
    """Runs (kind, value, first, n) to (placements, pieces left, gaps left).

    From the largest value down, gaps lie on a stack, so its top is the smallest gap that holds the length at hand. What a
    piece leaves of a gap is offered to later lengths if it is not below ``least``, the low end of the range.
    A placement (length, rank, n, sequence, each, gap) puts ``each`` pieces into each of ``n`` sequences."""
    queue = [(-value, kind, first, n) for kind, value, first, n in rows]
    heapify(queue)
    stack, out, left, small = [], [], [], []
    while queue:
        value, kind, first, n = heappop(queue)
        value = -value
        if kind == GAP:
            stack.append((value, first, n))
            continue
        while n and stack:
            gap, seq, many = stack.pop()
            each = gap // value
            used = min(many, n // each)
            if not used:
                each, used = n, 1
            out.append((value, first, used, seq, each, gap))
            first, n, rest = first + each * used, n - each * used, gap - each * value
            if rest >= least:
                heappush(queue, (-rest, GAP, seq, used))
            elif rest:
                small.append((rest, seq, used))
            if many > used:
                stack.append((gap, seq + used, many - used))
        if n:
            left.append((value, first, n))
    return out, left, stack + small


def _runs(rows: list[tuple]) -> pa.Table:
    names, kinds = [c.split()[0] for c in RUNS.split(", ")], (pa.int32(), *(pa.int64(),) * 6)
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(kinds)
    return pa.table([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=names)


def _swept(table: pa.Table, least: int) -> list[tuple]:
    """One task's sweep: placements pass, the runs that are left stay pieces and gaps."""
    rows = list(zip(*(table.column(c.split()[0]).to_pylist() for c in RUNS.split(", ")), strict=True))
    out, left, gaps = sweep([r[:4] for r in rows if r[0] in (ITEM, GAP)], least)
    made = [(PLACED, *p) for p in out]
    made += [(kind, *r, None, None, None) for kind, some in ((ITEM, left), (GAP, gaps)) for r in some]
    return made + [r for r in rows if r[0] in (PLACED, COUNT)]


def _own_range(size: int, spans: int):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        return _runs(_swept(table, key[0].as_py() * size // spans + 1))

    return run


def _left_over(size: int):
    def run(table: pa.Table) -> pa.Table:
        rows = _swept(table, 1)
        top = max((r[1] for r in rows if r[0] == GAP), default=0)
        high = [(r[1], r[3]) for r in rows if r[0] == ITEM and r[1] > top]
        own = sum(n for length, n in high if length > size // 2)
        new = own or -(-sum(length * n for length, n in high) // size)
        number = next(r[3] for r in rows if r[0] == COUNT)
        rows = [r for r in rows if r[0] != COUNT] + [(COUNT, 0, 0, number + new, None, None, None)]
        return _runs(rows + ([(GAP, size, number, new, None, None, None)] if new else []))

    return run


def superstep(runs: DataFrame, size: int = SIZE, spans: int = SPANS) -> DataFrame:
    """``runs`` after one sweep of each range, one of what the ranges left over, and the opening of sequences."""
    span = F.floor((F.col("value") - 1) * spans / size)
    own = runs.where(F.col("kind") != PLACED).groupBy(span.alias("span")).applyInArrow(_own_range(size, spans), RUNS)
    return own.groupBy(F.lit(0).alias("all")).applyInArrow(_left_over(size), RUNS)


def plan(counts: DataFrame, size: int = SIZE) -> list[DataFrame]:
    """Supersteps over (length, n): their tables, which hold the placements."""
    spark = counts.sparkSession
    none = [F.lit(None).cast("long").alias(c) for c in ("seq", "each", "gap")]
    start = counts.select(F.lit(ITEM).alias("kind"), F.col("length").cast("long").alias("value"), F.lit(0).cast("long").alias("first"), F.col("n").cast("long"), *none)
    made = [cut(start.unionByName(spark.createDataFrame([(COUNT, 0, 0, 0, None, None, None)], RUNS)))]
    left = not counts.isEmpty()
    while left:
        seen = Observation()
        made.append(cut(superstep(made[-1], size).observe(seen, F.count(F.when(F.col("kind") == ITEM, 1)).alias("left"))))
        left = seen.get["left"]
    return made


def pack(docs: DataFrame, size: int = SIZE, vocabulary: str = VOCABULARY, ranks: str | None = RANKS, end_id: int = END_ID) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) of every piece."""
    parts = cut(pieces(docs, size, vocabulary, ranks, end_id))
    per = cut(parts.groupBy("length", "task").agg(F.count("*").alias("n")))
    made = plan(per.groupBy("length").agg(F.sum("n").alias("n")), size)
    # a superstep makes at most a placement a run: some thousands in all, whatever the corpus
    rows = [r for m in made for r in m.where(F.col("kind") == PLACED).select("value", "first", "n", "seq", "each", "gap").collect()]
    drop(*made)
    rows.sort()
    length, rank, many, seq, each, gap = (np.array(c, np.int64) for c in (zip(*rows, strict=True) if rows else ((),) * 6))
    begins = (length << np.int64(44)) + rank

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            size_of, nth = batch.column("length").to_numpy(), batch.column("before").to_numpy() + batch.column("turn").to_numpy()
            at = np.searchsorted(begins, (size_of << np.int64(44)) + nth, "right") - 1
            inside = nth - rank[at]  # the sequences of a placement take one piece each in turn
            kept = [batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            more = [pa.array(seq[at] + inside % many[at]), pa.array(size - gap[at] + inside // many[at] * size_of)]
            yield pa.RecordBatch.from_arrays([*kept, *more], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    # a row a task and length; earlier tasks come first
    per = per.withColumn("before", F.expr("sum(n) over (partition by length order by task rows between unbounded preceding and current row) - n")).drop("n")
    per = F.broadcast(per) if per.limit(BROADCAST_COUNTS + 1).count() <= BROADCAST_COUNTS else per
    fields = ["doc_id", "piece", "start", "length", "ids_crc32", "turn", "before"]
    return parts.join(per, ["length", "task"]).select(fields).mapInArrow(place, f"{PIECES}, sequence_id long, offset long")
