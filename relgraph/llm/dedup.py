"""Near-duplicate groups by HyperMinHash sketches, banding and exact confirmation.

1. One pass hashes every text's distinct word shingles. Each hash falls into one of 336 buckets;
   a bucket keeps the smallest remainder in compressed form: its leading-zero count and the ten
   bits after the leading one (16 bits together, 672 bytes a document).
2. Documents of one equal shingle set collapse to a representative, so copies are never paired.
3. Empty registers borrow from filled ones, so that short texts are told apart as well as long
   ones; six registers a band give 56 band keys, and representatives that share a key form a
   bucket. The chance to miss a pair at similarity 0.75 is about 2e-5, at 0.8 below 1e-7.
4. Buckets are worked off by pivots: a round compares some pivots of a bucket with its members
   of other components, not all pairs; members already joined need no comparison. There are eight times
   as many pivots each round, and a bucket rests when all its members are joined or were pivots,
   so no pair that could matter is left out whatever the bucket's size.
5. A pair is first estimated from registers, corrected for accidental register collisions, and
   dropped when far below the threshold; the rest is confirmed on full shingle sets.
6. Confirmed links become components by star contraction.

Defined cases: a null text, or one without words, has an empty set and is linked with nothing;
a text of fewer words than the shingle length has its whole word sequence as one shingle; rows
that repeat a doc_id are one document to the groups, with the links of all its texts; ties go to the smaller doc_id; rows without
doc_id are linked with nothing: component_id null, kept true; very long texts are hashed whole; an empty table gives no rows;
further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import floor, log

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algos.components import star_components
from ..plans.storage import cut, drop
from .textkit import LOWER, NOT_SPACE, Block, blocks, in_row, mix, ngrams

SHINGLE = 5
BUCKETS = 336
BAND_ROWS = 6
MANTISSA = 10
EMPTY = np.uint16(0xFFFF)
PIVOTS = (1, 8, 64)  # then eight times as many each round
PART = 256
SIGMAS = 4.0
#: Classes of set size for each factor of e.
CLASSES = 20


def shingles(block: Block, k: int = SHINGLE) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of every row."""
    lower = Block(block.first, block.last, LOWER[block.data], block.starts)
    begin, end, row = lower.spans(NOT_SPACE)
    words = lower.hashes(lower.prefix(), begin, end)
    keys, at = ngrams(words, row, k)
    cut_at = np.searchsorted(row[at], np.arange(block.rows + 1))
    first = np.searchsorted(row, np.arange(block.rows + 1))
    out = []
    for r in range(block.rows):
        a, z = cut_at[r], cut_at[r + 1]
        if a < z:
            out.append(np.unique(keys[a:z]))
        elif first[r] < first[r + 1]:  # fewer than k words
            n = first[r + 1] - first[r]
            out.append(ngrams(words[first[r] : first[r + 1]], row[first[r] : first[r + 1]], n)[0])
        else:
            out.append(keys[:0])
    return out


def registers(hashes: np.ndarray, row: np.ndarray, rows: int, buckets: int = BUCKETS) -> np.ndarray:
    """rows x buckets: leading zeros and mantissa of the smallest remainder, EMPTY without one."""
    low = np.full(rows * buckets, np.uint64(0xFFFFFFFFFFFFFFFF))
    np.minimum.at(low, row * buckets + (hashes % np.uint64(buckets)).astype(np.int64), hashes // np.uint64(buckets))
    return compress(low, buckets).reshape(rows, buckets)


def compress(value: np.ndarray, buckets: int = BUCKETS) -> np.ndarray:
    """A remainder below 2**64 / buckets as 16 bits, ascending with the remainder's size class."""
    width = 65 - buckets.bit_length()
    out = np.full(len(value), EMPTY)
    some = value < np.uint64(1 << width)
    v = value[some]
    top = np.frexp(v.astype(np.float64))[1]  # bit length, give or take a carry at 2**53 and more
    top = np.where((v >> np.minimum(np.maximum(top, 1) - 1, 63).astype(np.uint64)) == 0, top - 1, top)
    top = np.maximum(top, 1)
    zeros = width - top
    shift = top - 1 - MANTISSA
    tail = np.where(shift >= 0, v >> np.maximum(shift, 0).astype(np.uint64), v << np.maximum(-shift, 0).astype(np.uint64))
    out[some] = ((zeros.astype(np.uint64) << np.uint64(MANTISSA)) | (tail & np.uint64((1 << MANTISSA) - 1))).astype(np.uint16)
    return out


def estimate(a: np.ndarray, b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Jaccard similarity from two register tables less accidental collisions, and the buckets it rests on."""
    buckets = a.shape[1]
    some = (a != EMPTY) | (b != EMPTY)
    used = some.sum(1)
    equal = ((a == b) & some).sum(1)
    level = np.arange(0, 64)[None, :]
    # chance that a bucket of a set of n has its smallest remainder in the size class of so many zeros
    hi, lo = 0.5**level, np.where(level < 63, 0.5 ** (level + 1), 0.0)

    def of(n: np.ndarray) -> np.ndarray:
        load = n[:, None] / buckets
        return np.exp(-load * lo) - np.exp(-load * hi)

    chance = (of(n_a) * of(n_b)).sum(1) * 2.0**-MANTISSA
    stray = chance * used
    return np.clip((equal - stray) / np.maximum(used - stray, 1), 0, 1), used


def _sketches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for block in blocks(batch.column(1)):
            sets = shingles(block)
            n = np.array([len(s) for s in sets])
            flat = np.concatenate(sets)
            row = np.repeat(np.arange(block.rows), n)
            regs = registers(flat, row, block.rows)
            total, twist = np.zeros(block.rows, np.uint64), np.zeros(block.rows, np.uint64)
            np.add.at(total, row, mix(flat + np.uint64(7)))
            np.bitwise_xor.at(twist, row, mix(flat ^ np.uint64(0x5851F42D4C957F2D)))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).slice(block.first, block.rows), batch.column(2).slice(block.first, block.rows), pa.array(n, pa.int64()), pa.array(total.view(np.int64)), pa.array(twist.view(np.int64)),
                    pa.array([r.tobytes() for r in regs], pa.binary()),
                ],
                ["doc_id", "text_hash", "n_shingles", "set_a", "set_b", "regs"],
            )


def _text_hash():
    return F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))


def sketch(docs: DataFrame) -> DataFrame:
    """(doc_id, text_hash, n_shingles, set_a, set_b, regs): 128 bits that name the set, and its registers."""
    one = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"), _text_hash().alias("text_hash"))
    return one.mapInArrow(_sketches, "doc_id long, text_hash long, n_shingles long, set_a long, set_b long, regs binary")


def _borrow_table(buckets: int, tries: int = 64) -> np.ndarray:
    at = np.arange(tries * buckets, dtype=np.uint64) + np.uint64(0xB0440)
    return (mix(at * np.uint64(0x9E3779B97F4A7C15)) % np.uint64(buckets)).astype(np.int64).reshape(tries, buckets)


def densify(regs: np.ndarray) -> np.ndarray:
    """Fill each empty register from a filled one, chosen by a fixed sequence of places, so that equal sets stay equal
    and two sets' registers agree as often as they are similar. Rows without any register stay empty."""
    out = regs.copy()
    row, at = np.nonzero(regs == EMPTY)
    some = (regs != EMPTY).any(1)[row]
    row, at = row[some], at[some]
    for places in _borrow_table(regs.shape[1]):
        if not len(row):
            return out
        got = regs[row, places[at]]
        full = got != EMPTY
        out[row[full], at[full]] = got[full]
        row, at = row[~full], at[~full]
    step = 1
    while len(row):  # a few registers for many places: the next one in order
        got = regs[row, (at + step) % regs.shape[1]]
        full = got != EMPTY
        out[row[full], at[full]] = got[full]
        row, at, step = row[~full], at[~full], step + 1
    return out


def band_keys(regs: np.ndarray) -> np.ndarray:
    """rows x bands: a key of six registers each, after borrowing."""
    bands = densify(regs).reshape(len(regs), -1, BAND_ROWS)
    keys = np.zeros(bands.shape[:2], np.uint64)
    for k in range(BAND_ROWS):
        keys = mix(keys * np.uint64(0xD1342543DE82EF95) + bands[:, :, k])
    return in_row(keys, np.broadcast_to(np.arange(keys.shape[1]), keys.shape)).view(np.int64)


def _room(least: float, used: np.ndarray, n_a: np.ndarray, n_b: np.ndarray) -> np.ndarray:
    """How far an estimate may fall below the truth: registers are a sample, without repetition, of the union's members."""
    union = np.maximum((n_a + n_b) / (1 + least), used)
    return SIGMAS * np.sqrt(least * (1 - least) * np.maximum(union - used, 0.05 * union) / np.maximum(union - 1, 1) / np.maximum(used, 1))


def _bands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    per = BUCKETS // BAND_ROWS
    for batch in batches:
        if not batch.num_rows:
            continue
        for at in range(0, batch.num_rows, 2048):
            part = batch.slice(at, 2048)
            keys = band_keys(np.frombuffer(b"".join(part.column(2).to_pylist()), np.uint16).reshape(-1, BUCKETS))
            take = pa.array(np.repeat(np.arange(part.num_rows), per))
            # similar sets have similar sizes: what is paired later has classes near each other
            size = np.floor(np.log(part.column(1).to_numpy()) * CLASSES).astype(np.int16)
            yield pa.RecordBatch.from_arrays([pa.array(keys.ravel()), part.column(0).take(take), pa.array(size).take(take)], ["key", "id", "size"])


def _likely(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint16).reshape(-1, BUCKETS) for c in ("regs_a", "regs_b"))
            n_a, n_b = (batch.column(c).to_numpy(zero_copy_only=False).astype(float) for c in ("n_a", "n_b"))
            j, used = estimate(a, b, n_a, n_b)
            room = _room(least, used, n_a, n_b)
            ok = (j >= least - room) & (np.minimum(n_a, n_b) >= least * np.maximum(n_a, n_b) - 1e-9)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(pa.array(ok)), batch.column("b").filter(pa.array(ok))], ["a", "b"])

    return run


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for block in blocks(batch.column(1)):
            packed = [np.ascontiguousarray(s.astype("<u8")).view(np.uint8).reshape(-1, 8)[:, 2:].tobytes() for s in shingles(block)]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(block.first, block.rows), pa.array(packed, pa.binary())], ["id", "grams"])


def _unpack(raw: bytes) -> np.ndarray:
    """Six leading bytes of each hash, in the order of the whole hashes."""
    out = np.zeros((len(raw) // 6, 8), np.uint8)
    out[:, 2:] = np.frombuffer(raw, np.uint8).reshape(-1, 6)
    return out.reshape(-1).view("<u8")


def _confirm(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok, last, right = [], None, None
            for x, y in zip(batch.column("grams_a"), batch.column("grams_b"), strict=True):
                y = y.as_py()
                if y != last:
                    last, right = y, _unpack(y)
                left = _unpack(x.as_py())
                small, big = (left, right) if len(left) <= len(right) else (right, left)
                if len(big):
                    at = np.minimum(np.searchsorted(big, small), len(big) - 1)
                    both = int((big[at] == small).sum())
                else:
                    both = 0
                ok.append(100 * both >= percent * (len(left) + len(right) - both))
            kept = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(kept), batch.column("b").filter(kept)], ["a", "b"])

    return run


def _first_pairs(members: DataFrame, steps: int) -> DataFrame:
    """Distinct (a, b): the most famous member of every bucket against its other members."""
    low = members.groupBy("key").agg(F.max(F.struct("fame", "id", "size")).alias("low")).select("key", F.col("low.id").alias("b"), F.col("low.size").alias("size_b"))
    met = members.join(low, "key").where(F.expr(f"id != b and abs(size - size_b) <= {steps}")).select(F.col("id").alias("a"), "b")
    return met.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def _compare(steps: int, least: float):
    """Rows of (key, members of a part of a bucket, pivots of the bucket) in, pairs that may be similar out.

    A pair is compared in the bucket of the first band that it shares, and left out where the
    registers' agreement is ``SIGMAS`` deviations below the threshold."""

    def side(lists: pa.Array) -> tuple[np.ndarray, ...]:
        """All members of some buckets in a row, and how many there are of each bucket."""
        flat = lists.flatten()
        numbers = [flat.field(k).to_numpy(zero_copy_only=False) for k in range(4)]
        regs = np.frombuffer(b"".join(flat.field(4).to_pylist()), np.uint16).reshape(-1, BUCKETS)
        return *numbers, regs, band_keys(regs), np.asarray(lists.value_lengths())

    def likely(part: pa.RecordBatch) -> pa.RecordBatch:
        ids, comp, turn, n, regs, keys, many = side(part.column(1))
        p_ids, p_comp, p_turn, p_n, p_regs, p_keys, p_many = side(part.column(2))
        # every member of a bucket beside every pivot of the bucket
        bucket = np.repeat(np.arange(len(many)), many * p_many)
        nth = np.arange(len(bucket)) - np.repeat(np.cumsum(many * p_many) - many * p_many, many * p_many)
        i = (np.cumsum(many) - many)[bucket] + nth // p_many[bucket]
        k = (np.cumsum(p_many) - p_many)[bucket] + nth % p_many[bucket]
        key = part.column(0).to_numpy()
        ok = (comp[i] != p_comp[k]) & (turn[i] > p_turn[k]) & (np.minimum(n[i], p_n[k]) >= least * np.maximum(n[i], p_n[k]) - 1e-9)
        i, k, key = i[ok], k[ok], key[bucket[ok]]
        found = [(ids[:0], ids[:0])]
        for at in range(0, len(i), 1 << 13):
            x, y = i[at : at + (1 << 13)], k[at : at + (1 << 13)]
            first = (keys[x] == p_keys[y]).argmax(1)
            ok = keys[x, first] == key[at : at + (1 << 13)]
            x, y = x[ok], y[ok]
            n_a, n_b = n[x].astype(float), p_n[y].astype(float)
            j, used = estimate(regs[x], p_regs[y], n_a, n_b)
            ok = j >= least - _room(least, used, n_a, n_b)
            found.append((ids[x[ok]], p_ids[y[ok]]))
        a, b = (np.concatenate(z) for z in zip(*found, strict=True))
        return pa.RecordBatch.from_arrays([pa.array(np.maximum(a, b)), pa.array(np.minimum(a, b))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            many = np.asarray(batch.column(1).value_lengths(), np.int64) + np.asarray(batch.column(2).value_lengths())
            load, at = np.cumsum(many), 0
            while at < batch.num_rows:  # some thousand members at a time, one bucket at least
                stop = max(at + 1, int(np.searchsorted(load, load[at] - many[at] + 4096, "right")))
                yield likely(batch.slice(at, stop - at))
                at = stop

    return run


def _later_pairs(members: DataFrame, regs: DataFrame, n: int, steps: int, least: float) -> DataFrame:
    """Distinct (a, b): the first ``n`` pivots of every bucket against its members of other components.

    Members meet pivots part by part, ``PART`` of each, inside numpy; no pair becomes a row
    unless it may be similar."""
    known = members.join(regs, "id").withColumn("one", F.struct("id", "comp", "turn", "n_shingles", "regs"))
    number = F.ceil(F.col("total") / PART)
    all_of = known.groupBy("key", F.pmod(F.xxhash64("id"), number).alias("part")).agg(F.collect_list("one").alias("members"))
    first = known.where(F.col("turn") <= n).groupBy("key", F.floor((F.col("turn") - 1) / PART).alias("p_part"), number.alias("parts")).agg(F.collect_list("one").alias("pivots"))
    # pivots go to every part of their bucket, so the parts of a large bucket meet them in different tasks
    first = first.select("key", "pivots", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"))
    met = all_of.join(first, ["key", "part"]).select("key", "members", "pivots")
    return met.mapInArrow(_compare(steps, least), "a long, b long").distinct()


def _turns(members: DataFrame) -> DataFrame:
    """The buckets of several components, with their members but those of the most frequent component numbered.

    The latter are never pivots: the others, who are, meet them all. So a large component's
    members are not sorted, and what is sorted are the strangers of a bucket."""
    shares = members.groupBy("key", "comp").agg(F.count("*").alias("share"))
    top = shares.groupBy("key").agg(F.max(F.struct("share", "comp")).alias("top"), F.sum("share").alias("total"), F.count("*").alias("comps"))
    known = cut(members.join(top.where("comps > 1").select("key", "total", F.col("top.comp").alias("top")), "key"))
    rest = known.where("comp = top").select("key", "id", "size", "fame", "comp", "total", F.lit(1 << 60).alias("turn"))
    turn = F.expr("cast(row_number() over (partition by key order by fame desc, id) as long)")
    out = rest.unionByName(known.where("comp != top").select("key", "id", "size", "fame", "comp", "total", turn.alias("turn")))
    out.known = known
    return out


def near_duplicates(docs: DataFrame, percent: int = 75) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of every row of ``docs``."""
    return _judged(docs, percent).select("doc_id", "n_shingles", "component_id", "kept")


def _judged(docs: DataFrame, percent: int) -> DataFrame:
    """As :func:`near_duplicates`, with the set's name and a hash of the text."""
    least = percent / 100
    sketched = cut(sketch(docs))
    some = sketched.where("n_shingles > 0 and doc_id is not null")
    named = some.groupBy("set_a", "set_b", "n_shingles").agg(F.min("doc_id").alias("id"))
    own = named.join(some.withColumnRenamed("doc_id", "id"), ["id", "set_a", "set_b", "n_shingles"]).dropDuplicates(["id", "set_a", "set_b"])
    bands = cut(own.select("id", "n_shingles", "regs").mapInArrow(_bands, "key long, id long, size short"))
    shared = bands.groupBy("key").agg(F.count("*").alias("n"), F.min("id").alias("low"), F.max("id").alias("high")).where("low < high").select("key", "n")
    met = cut(bands.join(shared, "key"))
    # a member that shares large buckets on many bands stands in the middle of its group: it makes a good pivot
    fame = met.groupBy("id").agg(F.sum("n").alias("fame"))
    members = cut(met.select("key", "id", "size").join(fame, "id"))
    drop(bands, met)
    wanted = members.select("id").distinct()
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string"))
    regs = some.select(F.col("doc_id").alias("id"), "n_shingles", "regs")
    steps = floor(log(1 / least) * CLASSES) + 1
    links: list[DataFrame] = []
    sets = found = None
    turn = 0
    while True:
        n = PIVOTS[turn] if turn < len(PIVOTS) else PIVOTS[-1] * 8 ** (turn - len(PIVOTS) + 1)
        pairs = _later_pairs(members, regs, n, steps, least) if turn else _first_pairs(members, steps)
        if not turn:
            pairs = pairs.join(regs.select(F.col("id").alias("a"), F.col("n_shingles").alias("n_a"), F.col("regs").alias("regs_a")), "a")
            pairs = pairs.join(regs.select(F.col("id").alias("b"), F.col("n_shingles").alias("n_b"), F.col("regs").alias("regs_b")), "b")
            pairs = pairs.mapInArrow(_likely(least), "a long, b long").distinct()
        likely = cut(pairs)
        if sets is None:
            sets = cut(texts.join(wanted, "id").mapInArrow(_sets, "id long, grams binary"))
        checked = likely.join(sets.select(F.col("id").alias("a"), F.col("grams").alias("grams_a")), "a")
        checked = checked.join(sets.select(F.col("id").alias("b"), F.col("grams").alias("grams_b")), "b")
        new = cut(checked.mapInArrow(_confirm(percent), "a long, b long").distinct())
        drop(likely)
        if found is None or not new.isEmpty():
            links.append(new)
            every = links[0]
            for more in links[1:]:
                every = every.unionByName(more)
            drop(found)
            found = star_components(every)
        of = found.select("id", "component")
        # a pivot has met all others of its bucket and leaves it
        left = (members.where(F.col("turn") > n) if turn else members).select("key", "id", "size", "fame").join(of, "id", "left").withColumn("comp", F.coalesce("component", "id")).select("key", "id", "size", "fame", "comp")
        numbered = _turns(left)
        old, members = members, cut(numbered)
        drop(old, numbered.known)
        turn += 1
        if members.isEmpty():
            break
    drop(sets)
    of = found.select(F.col("id").alias("low"), "component")
    named = named.withColumnRenamed("id", "low").join(of, "low", "left").withColumn("component_id", F.coalesce("component", "low"))
    classes = cut(named.select("set_a", "set_b", "n_shingles", "component_id"))
    drop(found, members)
    out = sketched.select("doc_id", "n_shingles", "set_a", "set_b", "text_hash").join(classes, ["set_a", "set_b", "n_shingles"], "left")
    own = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", "set_a", "set_b", "text_hash", own.alias("component_id"), F.col("doc_id").eqNullSafe(own).alias("kept"))


def keep_one(docs: DataFrame, percent: int = 75) -> DataFrame:
    """One row of ``docs`` for each group: that of the smallest doc_id. Rows without doc_id stay.

    Where that doc_id stands on several texts, one row of each different shingle set stays, that of the smallest hash of its
    text: no other row has such a set, so none of them would be left otherwise."""
    kept = _judged(docs, percent).where("kept and doc_id is not null").groupBy("doc_id", "set_a", "set_b").agg(F.min("text_hash").alias("hash"))
    kept = kept.select(F.col("doc_id").alias("id"), "hash").distinct()
    named = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("doc"), F.col("doc_id").cast("long").alias("id"), _text_hash().alias("hash"))
    one = named.where("id is not null").join(kept, ["id", "hash"]).dropDuplicates(["id", "hash"])
    return one.select("doc.*").unionByName(named.where("id is null").select("doc.*"))
