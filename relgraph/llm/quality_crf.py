"""Document quality by a linear-chain conditional random field over lines.

Every line with a word is a position of a two-state chain (good, bad). Its evidence is a vector
of surface features of the line and of the lines before and after it; transition weights tie
neighbours. Forward-backward gives each line's marginal of being good, and the marginals,
weighted by line length, average to the document's score.

The field is fitted on the driver by limited-memory quasi-Newton steps on a bounded sample of
labelled rows: ``PER_CLASS`` documents of each class, the smallest hashes of doc_id, whose lines inherit the document's label. The
lines of a document are cut into chains of at most ``CHAIN`` lines, features of neighbouring lines included, and of each class
``PER_CLASS`` chains are taken: one of every document by hash, then a second one and so on. So a document of any length teaches, and
the driver holds 2 * PER_CLASS * CHAIN lines of some 50 floats at most. Features of the sample are made on the
executors by the same code that scores. Everything else sees whole texts.

Defined cases: a null or empty text, or one without words, scores the sample's share of good
documents; with no labelled rows of both classes the field is flat and every score is that
share (0.5 if nothing is labelled); labels other than 0 and 1 are ignored, repeated label rows
count once, and a doc_id labelled both ways is left out. Rows are scored one by one, whole texts of any length, so
repeated rows, ties and further columns change nothing; an empty table scores no rows, and teaches nothing.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import cut, drop
from .textkit import LOWER, NOT_SPACE, Block, blocks, byte_class, in_row, later_copies, mix, ngrams, prefix_count, repeated

PER_CLASS = 3000
#: Longest chain of lines in the fitting sample.
CHAIN = 100
CLASSES = (
    byte_class(*((ord(c), ord(c)) for c in "#*$%&<>@^~_=+\\/")),
    byte_class((33, 33)),
    byte_class((124, 124)),
    byte_class((65, 90)),
    byte_class((48, 57)),
    byte_class((44, 44), (46, 46), (59, 59), (58, 58), (63, 63)),
    byte_class((128, 255)),
)
TERMINAL = byte_class(*((ord(c), ord(c)) for c in ".!?:;\"')"))
N_OWN = len(CLASSES) + 11


def line_features(block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features (own, then the line before's, then the line after's), character weight and row of each line with a word."""
    begin, end, row = block.spans(NOT_SPACE)
    l_begin, l_end, l_row = block.lines()
    first, last = np.searchsorted(begin, l_begin), np.searchsorted(begin, l_end)
    full = last > first
    first, last, l_row = first[full], last[full], l_row[full]
    n = (last - first).astype(float)
    if not len(n):
        return np.zeros((0, 3 * N_OWN + 1), np.float32), n, l_row
    line = np.repeat(np.arange(len(n)), last - first)
    a, z = begin[first], end[last - 1]
    size = (z - a).astype(float)
    lower = Block(block.first, block.last, LOWER[block.data], block.starts)
    prefix = lower.prefix()
    words = lower.hashes(prefix, begin, end)
    length = (end - begin).astype(float)
    own = np.empty((len(n), N_OWN), np.float32)
    for k, of in enumerate(CLASSES):
        c = prefix_count(of[block.data])
        own[:, k] = (c[z] - c[a]) / size
    k = len(CLASSES)
    total = np.bincount(line, length, len(n))
    spread = np.sqrt(np.maximum(np.bincount(line, length**2, len(n)) / n - (total / n) ** 2, 0))
    same = np.zeros(len(words), bool)
    same[1:] = (words[1:] == words[:-1]) & (line[1:] == line[:-1])
    again = repeated(in_row(words, line))
    keys, at = ngrams(words, row, 3)
    windows = np.zeros(len(words), bool)
    windows[at[repeated(in_row(keys, row[at]))]] = True
    upper = byte_class((65, 90))[block.data[begin]]
    own[:, k] = np.minimum(total / n, 20) / 10
    own[:, k + 1] = np.minimum(spread, 10) / 5
    own[:, k + 2] = np.minimum(np.log1p(n), 7) / 3
    own[:, k + 3] = np.minimum(np.log1p(size), 9) / 4
    own[:, k + 4] = np.bincount(line, same, len(n)) / n
    own[:, k + 5] = np.bincount(line, again, len(n)) / n
    own[:, k + 6] = np.bincount(line, windows, len(n)) / n
    own[:, k + 7] = later_copies(in_row(lower.hashes(prefix, a, z), l_row))
    own[:, k + 8] = np.bincount(line, upper, len(n)) / n
    own[:, k + 9] = TERMINAL[block.data[z - 1]]
    own[:, k + 10] = np.bincount(line, length == 1, len(n)) / n
    out = np.zeros((len(n), 3 * N_OWN + 1), np.float32)
    out[:, :N_OWN] = own
    joined = l_row[1:] == l_row[:-1]
    out[1:, N_OWN : 2 * N_OWN][joined] = own[:-1][joined]
    out[:-1, 2 * N_OWN : 3 * N_OWN][joined] = own[1:][joined]
    out[:, -1] = 1
    return out, size, l_row


@dataclass(frozen=True)
class Field:
    """Log-odds weights of the state good against bad, the transition matrix and the prior."""

    weights: np.ndarray
    moves: np.ndarray  # 2 x 2 log potentials, from state to state
    prior: float

    def marginals(self, x: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        """P(good) of every line, the expected pair counts, and the sum of log partition functions."""
        return chain(x.astype(float) @ self.weights, self.moves, row)


def chain(odds: np.ndarray, moves: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Forward-backward over many chains at once; ``row`` ascends and tells the chains apart.

    Chains are stepped through together, longest first, so each step is one vector operation."""
    n = len(odds)
    if not n:
        return np.zeros(0), np.zeros((2, 2)), 0.0
    head = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
    size = np.diff(np.concatenate([head, [n]]))
    order = np.argsort(-size, kind="stable")
    head, size = head[order], size[order]
    alive = np.searchsorted(-size, -np.arange(1, size[0] + 1), "right")
    node = np.stack([np.zeros(n), odds], 1)  # state 0 bad, state 1 good
    alpha, beta = node.copy(), np.zeros((n, 2))
    for t in range(1, size[0]):
        at = head[: alive[t]] + t
        came = alpha[at - 1]
        alpha[at] += np.logaddexp(came[:, :1] + moves[0], came[:, 1:] + moves[1])
    for t in range(size[0] - 2, -1, -1):
        at = head[: alive[t + 1]] + t
        go = beta[at + 1] + node[at + 1]
        beta[at] = np.logaddexp(moves[:, 0] + go[:, :1], moves[:, 1] + go[:, 1:])
    both = alpha + beta
    z = np.logaddexp(both[:, 0], both[:, 1])
    good = np.exp(both[:, 1] - z)
    inner = np.flatnonzero(row[1:] == row[:-1])
    pairs = np.zeros((2, 2))
    for i in (0, 1):
        for j in (0, 1):
            pairs[i, j] = np.exp(alpha[inner, i] + moves[i, j] + node[inner + 1, j] + beta[inner + 1, j] - z[inner]).sum()
    return good, pairs, float(z[head].sum())


def fit_field(x: np.ndarray, row: np.ndarray, good: np.ndarray, prior: float, penalty: float = 1e-4, steps: int = 80) -> Field:
    """Penalised conditional likelihood of the lines' labels, by limited-memory BFGS."""
    x, y = x.astype(float), good.astype(float)
    inner = np.flatnonzero(row[1:] == row[:-1])
    seen = np.zeros((2, 2))
    np.add.at(seen, (good[inner].astype(int), good[inner + 1].astype(int)), 1)
    d, n = x.shape[1], max(1, len(np.unique(row)))
    observed = x.T @ y
    move_penalty = 1e-2  # whole documents share a label: without it staying would be certain

    def loss(p: np.ndarray) -> tuple[float, np.ndarray]:
        w, moves = p[:d], p[d:].reshape(2, 2)
        marginal, pairs, z = chain(x @ w, moves, row)
        value = (z - observed @ w - (seen * moves).sum()) / n + penalty / 2 * w @ w + move_penalty / 2 * (moves**2).sum()
        grad = np.concatenate([(x.T @ marginal - observed) / n + penalty * w, ((pairs - seen) / n + move_penalty * moves).ravel()])
        return value, grad

    p = np.zeros(d + 4)
    value, grad = loss(p)
    past: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(steps):
        q, kept = grad.copy(), []
        for s, g in reversed(past):
            a = (s @ q) / (s @ g)
            q -= a * g
            kept.append(a)
        if past:
            q *= (past[-1][0] @ past[-1][1]) / (past[-1][1] @ past[-1][1])
        for (s, g), a in zip(past, reversed(kept), strict=True):
            q += s * (a - (g @ q) / (s @ g))
        rate = 1.0 if past else 1 / max(1.0, np.abs(grad).sum())
        while rate > 1e-10:
            new, new_grad = loss(p - rate * q)
            if new <= value - 1e-4 * rate * (grad @ q):
                break
            rate /= 2
        else:
            break
        s, g = -rate * q, new_grad - grad
        done = value - new < 1e-7 * max(1, abs(value))
        p, value, grad = p + s, new, new_grad
        if s @ g > 1e-12:
            past = [*past, (s, g)][-8:]
        if done:
            break
    return Field(p[:d], p[d:].reshape(2, 2), prior)


def score_block(block: Block, field: Field) -> np.ndarray:
    """Length-weighted mean of the lines' marginals, the prior for a row without lines."""
    x, size, row = line_features(block)
    good, _, _ = field.marginals(x, row)
    weight, total = np.bincount(row, size, block.rows), np.bincount(row, size * good, block.rows)
    return np.clip(np.where(weight > 0, total / np.maximum(weight, 1), field.prior), 0, 1)


def sample_ids(labels: DataFrame, per_class: int = PER_CLASS) -> DataFrame:
    """(doc_id, good) of at most ``per_class`` documents of each class: the smallest hashes."""
    one = (
        labels.select(F.col("doc_id").cast("long"), F.col("quality").cast("int"))
        .where("doc_id is not null and quality in (0, 1)")
        .groupBy("doc_id").agg(F.min("quality").alias("good"), F.max("quality").alias("top"))
        .where("good = top").select("doc_id", "good")
    )
    parts = [one.where(f"good = {c}").orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class) for c in (0, 1)]
    return parts[0].unionByName(parts[1])


def fit(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> Field:
    """Fit on the labelled documents among ``docs``; ``labels`` holds the rows that may be learnt from."""
    sample = F.broadcast(sample_ids(labels, per_class))  # two bounded limits: at most 2 * per_class rows
    chosen = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).join(sample, "doc_id")

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for block in blocks(batch.column(1)):
                x, _, row = line_features(block)
                edge = np.searchsorted(row, np.arange(block.rows + 1))
                at, turn, chains = [], [], []
                for r in range(block.rows):
                    heads = np.arange(edge[r], edge[r + 1], CHAIN)
                    order = np.argsort(mix(np.arange(len(heads), dtype=np.uint64) + np.uint64(ids[block.first + r] & 0x7FFFFFFF)), kind="stable")
                    for k, h in enumerate(heads[order][:per_class]):  # later ones cannot be among the sample's
                        at.append(r)
                        turn.append(k)
                        chains.append(x[h : min(h + CHAIN, edge[r + 1])].astype("<f4").tobytes())
                    if not len(heads):
                        at.append(r)
                        turn.append(0)
                        chains.append(b"")
                part, at = batch.slice(block.first, block.rows), pa.array(at, pa.int64())
                yield pa.RecordBatch.from_arrays([part.column(0).take(at), part.column(2).take(at), pa.array(turn, pa.int32()), pa.array(chains, pa.binary())], ["doc_id", "good", "turn", "x"])

    made = cut(chosen.select("doc_id", "text", "good").mapInArrow(features, "doc_id long, good int, turn int, x binary").dropDuplicates(["doc_id", "turn"]))
    parts = [made.where(f"good = {c}").orderBy("turn", F.xxhash64("doc_id"), "doc_id").limit(per_class) for c in (0, 1)]
    got = parts[0].unionByName(parts[1]).toPandas().sort_values(["doc_id", "turn"])
    drop(made)
    x = [np.frombuffer(v, "<f4").reshape(-1, 3 * N_OWN + 1) for v in got["x"]]
    first = got[got["turn"] == 0]
    prior = float(first["good"].mean()) if len(first) else 0.5
    keep = [i for i, v in enumerate(x) if len(v)]
    if not keep or first["good"].nunique() < 2:
        return Field(np.zeros(3 * N_OWN + 1), np.zeros((2, 2)), prior)
    row = np.repeat(np.arange(len(keep)), [len(x[i]) for i in keep])
    good = np.repeat(got["good"].to_numpy()[keep], [len(x[i]) for i in keep])
    return fit_field(np.concatenate([x[i] for i in keep]), row, good, prior)


def score(docs: DataFrame, field: Field) -> DataFrame:
    """(doc_id, score) of every row."""

    def scores(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in blocks(batch.column(1)):
                ids = batch.column(0).slice(block.first, block.rows)
                yield pa.RecordBatch.from_arrays([ids, pa.array(score_block(block, field))], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(scores, "doc_id long, score double")


def filter_documents(docs: DataFrame, field: Field, least: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that score ``least`` or more, unchanged and not shuffled."""
    at = docs.columns.index("text")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in blocks(batch.column(at)):
                yield batch.slice(block.first, block.rows).filter(pa.array(score_block(block, field) >= least))

    return docs.mapInArrow(keep, docs.schema)
