import math
import random
import re

from relgraph.llm import mixing


def water(sizes):
    """Targets by literally resharing the excess."""
    names = sorted((s for s in sizes if s is not None), key=lambda s: [ord(c) for c in s]) + ([None] if None in sizes else [])
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    goal, capped = 1.5 * sum(sizes.values()), set()
    while True:
        free = [s for s in names if s not in capped]
        left = goal - sum(2 * sizes[s] for s in capped)
        target = {s: 2.0 * sizes[s] for s in capped} | {s: left * weight[s] / sum(weight[f] for f in free) for s in free}
        over = {s for s in free if target[s] > 2 * sizes[s] + 1e-9}
        if not over:
            return target
        capped |= over


def corpus(seed=1, n=900):
    rng = random.Random(seed)
    names = ["b", "a", "ä", "Z", "c", "dd", None]
    return [(i, " ".join("w" * rng.randint(1, 3) for _ in range(rng.choice([0, 1, 7, 40, 200, rng.randint(1, 900)]))), rng.choice(names), 3) for i in range(n)]


def test_targets_sizes_and_reruns(spark):
    rows = [*corpus(), (5000, None, "b", 1), (5001, "", "empty", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, target int").repartition(5)
    got = mixing.mix(df).collect()
    assert len(got) == len(rows)
    source = {r[0]: r[2] for r in rows}
    size = {r[0]: len(re.findall(r"[^\x20\x09-\x0D]+", r[1] or "")) for r in rows}
    total, taken = {}, {}
    for r in got:
        s = source[r.doc_id]
        total[s], taken[s] = total.get(s, 0) + size[r.doc_id], taken.get(s, 0) + r.taken
        assert r.size == size[r.doc_id] and 0 <= r.taken <= 2 * r.size and r.taken == r.copies * r.size
    goal = water(total)
    for r in got:
        assert math.isclose(r.target, goal[source[r.doc_id]], rel_tol=1e-9, abs_tol=1e-9) and r.source_size == total[source[r.doc_id]]
    for s in total:
        assert abs(taken[s] - goal[s]) <= 1 + 0.001 * goal[s]
    again = mixing.mix(df.repartition(3)).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, again))
    often = {r.doc_id: r.copies for r in got}
    out = mixing.take(df).groupBy("doc_id").count().collect()
    assert {r.doc_id: r["count"] for r in out} == {k: v for k, v in often.items() if v}


def test_rates_are_tilted_by_size(spark):
    """Odds of a rate go up or down with the size in one direction for each source."""
    rows = [(i, "w " * (1 + i % 50), "a" if i % 4 else "b", 0) for i in range(4000)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string, x int")).collect()
    for rest in (0, 1):
        mean = {}
        for r in got:
            if (r.doc_id % 4 > 0) == bool(rest):
                mean.setdefault(r.size, []).append(r.copies)
        rates = [sum(v) / len(v) for _, v in sorted(mean.items())]
        first, last = sum(rates[:10]), sum(rates[-10:])
        assert all(abs(b - a) < 0.12 for a, b in zip(rates, rates[1:], strict=False)) or first == last == 20


def test_one_hot_class_and_no_rows(spark):
    df = spark.range(9000).selectExpr("id as doc_id", "if(id < 8000, 'a b c', repeat('x ', int(id % 97))) as text", "if(id < 8000, 'hot', 'cold') as source")
    got = mixing.mix(df).groupBy("source_size").agg({"taken": "sum", "target": "first"}).collect()
    for r in got:
        assert abs(r["sum(taken)"] - r["first(target)"]) <= 3
    assert mixing.mix(df.limit(0)).count() == 0
    for one in ("null", "7", "id % 3"):  # rows without doc_id, or with one that repeats, meet the target too
        same = spark.range(2000).selectExpr(f"cast({one} as long) as doc_id", "if(id < 1000, 'a b c d', concat('a ', id % 7)) as text", "if(id < 1000, 's', 't') as source").repartition(7)
        rows = mixing.mix(same).collect()
        for size in {r.source_size for r in rows}:
            part = [r for r in rows if r.source_size == size]
            assert abs(sum(r.taken for r in part) - part[0].target) <= 4
        if one == "null":
            out = mixing.take(same)
            assert out.columns == same.columns and out.count() == sum(r.copies for r in rows)
    names = df.limit(50).selectExpr("*", "1 as copies", "'x' as `_mix_size`", "2 as row", "3 as `a.b`")
    assert mixing.take(names).columns == names.columns
    twice = spark.createDataFrame([(1, "a b", "s"), (1, "a b", "s"), (None, "c", None)], "doc_id long, text string, source string")
    assert mixing.mix(twice).count() == 3


def test_rates_and_rounding_against_plain_python(spark):
    """Bisection on the dual of each source, then the systematic rounding from the largest size down."""
    rng = random.Random(9)
    rows = [(i, "w " * rng.choice([1, 2, 3, 5, 8, 13, 40, 100, 300]), rng.choice("abc")) for i in range(3000)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    source, per = {r[0]: r[2] for r in rows}, {}
    for r in got:
        per.setdefault(source[r.doc_id], {}).setdefault(r.size, []).append(r)
    for sizes in per.values():
        first = next(iter(sizes.values()))[0]
        target, total = first.target, first.source_size
        mean = sum(len(v) * x * x for x, v in sizes.items()) / total
        rate = lambda m, x: 2 / (1 + math.exp(-m * x / mean))  # noqa: B023, E731
        low, high = -50.0, 50.0
        for _ in range(200):
            middle = (low + high) / 2
            if sum(len(v) * x * rate(middle, x) for x, v in sizes.items()) < target:
                low = middle
            else:
                high = middle
        free, upto, moved = target < 2 * total * (1 - 1e-9), 0.0, 0
        for x in sorted(sizes, reverse=True):
            expected = len(sizes[x]) * (rate(low, x) if free else 2.0)
            want = math.floor(upto + expected + 0.5) - math.floor(upto + 0.5)
            upto += expected
            copies = [r.copies for r in sizes[x]]
            assert max(copies) - min(copies) <= 1
            moved += sum(copies) != want
        assert moved <= 2  # the two steps that mend the rounding move one size each
