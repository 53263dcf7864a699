import random
import re

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from relgraph.llm import dedup

SCHEMA = "doc_id long, text string, component long, id string"


def brute(rows, percent=75):
    """Components of all pairs compared on full sets."""
    sets = []
    for _, text in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set()))
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * len(sets[i] | sets[j]):
                a, b = sorted((find(rows[i][0]), find(rows[j][0])))
                root[b] = a
    return {(i, len(s), find(i), find(i) == i) for (i, _), s in zip(rows, sets, strict=True)}


def corpus(seed, n=150):
    rng = random.Random(seed)
    words = ["Ab", "cd", "ef", "gh", "ij", "kl", "mn", "öp", "qr", "st", "uv", "wx"]
    out, texts = [], []
    common = " ".join(rng.choices(words, k=40))
    for i in range(n):
        if texts and rng.random() < 0.6:
            w = rng.choice(texts).split()
            for _ in range(rng.randint(0, 3)):
                if w:
                    w[rng.randrange(len(w))] = rng.choice(words)
            t = " ".join(w)
        else:
            t = " ".join(rng.choices(words, k=rng.choice([1, 3, 4, 5, 6, 30, 80, 200])))
            if rng.random() < 0.3:
                t = f"{common} {t}"
        texts.append(t)
        out.append((i * 3, t))
    return out + [(1000, None), (1001, ""), (1002, " \n\t "), (1003, "one two"), (1004, "ONE\ttwo")]


def result(spark, rows):
    df = spark.createDataFrame([(i, t, 9, "x") for i, t in rows], SCHEMA).repartition(3)
    return {tuple(r) for r in dedup.near_duplicates(df).collect()}


def test_same_components_as_all_pairs(spark):
    rows = corpus(1)
    assert result(spark, rows) == brute(rows)


def test_a_chain_and_a_large_group(spark):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(2000)]
    chain, w = [], rng.choices(words, k=300)
    for i in range(60):  # each is near its neighbour, the ends are far apart
        w = list(w)
        for _ in range(3):
            w[rng.randrange(300)] = rng.choice(words)
        chain.append((i, " ".join(w)))
    base = rng.choices(words, k=300)
    group = []
    for i in range(60):
        v = list(base)
        v[rng.randrange(300)] = "edit%d" % i
        group.append((500 + i, " ".join(v)))
    rows = chain + group + [(900 + i, group[0][1]) for i in range(20)]
    assert result(spark, rows) == brute(rows)


def test_repeated_rows_and_no_rows(spark):
    rows = [(5, "a b c d e f g h"), (5, "a b c d e f g h"), (3, "a b c d e f g h"), (None, "x y")]
    assert result(spark, rows) == {(5, 4, 3, False), (3, 4, 3, True), (None, 1, None, True)}
    assert result(spark, []) == set()
    df = spark.createDataFrame([(i, t, 9, "x") for i, t in rows], SCHEMA)
    assert sorted(r.doc_id or -1 for r in dedup.keep_one(df).collect()) == [-1, 3]
    long = " ".join(str(i) for i in range(200_000))
    rows = [(1, long), (2, long + " end"), (7, "one text of its own here"), (7, "quite another text under that number"), (8, "one text of its own here")]
    df = spark.createDataFrame([(i, t, 9, "x") for i, t in rows], "doc_id long, text string, `_kept` long, hash string")
    kept = dedup.keep_one(df)
    assert kept.columns == df.columns and sorted((r.doc_id, r.text[:9]) for r in kept.collect()) == [(1, "0 1 2 3 4"), (7, "one text "), (7, "quite ano")]


def test_a_bucket_of_many_parts(spark, monkeypatch):
    """Members and pivots of one bucket are compared part by part."""
    monkeypatch.setattr(dedup, "PART", 8)
    rng = random.Random(6)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(120):  # all share most of a passage, few are near
        v = base + rng.choices([f"x{k}" for k in range(400)], k=rng.choice([4, 12, 24, 30]))
        rows.append((i, " ".join(v)))
    assert result(spark, rows) == brute(rows)


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 2**56 - 1), min_size=1, max_size=40))
def test_registers_hold_leading_zeros_and_mantissa(values):
    got = dedup.compress(np.array(values, np.uint64))
    for v, r in zip(values, got, strict=True):
        top = max(v.bit_length(), 1)
        tail = (v >> (top - 1 - 10) if top > 10 else v << (10 - top + 1)) & 1023
        assert int(r) == ((56 - top) << 10 | tail)


def test_estimate_is_near_the_truth():
    rng = np.random.default_rng(3)
    for same in (300, 900):
        a = rng.integers(0, 2**64, 1000, np.uint64)
        b = np.concatenate([a[:same], rng.integers(0, 2**64, 1000 - same, np.uint64)])
        ra, rb = (dedup.registers(x, np.zeros(1000, np.int64), 1) for x in (a, b))
        j, used = dedup.estimate(ra, rb, np.array([1000.0]), np.array([1000.0]))
        assert abs(j[0] - same / (2000 - same)) < 0.15 and used[0] > 300
