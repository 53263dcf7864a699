import re
from itertools import combinations

import numpy as np

from relgraph.llm import ann, chat, urls
from relgraph.llm import queries as q
from tests.conftest import SF2


def exact(rows, every, k):
    ids, x = [r[0] for r in rows], np.array([r[1] for r in rows], float)
    out = {}
    for i, v in rows:
        if i % every == 0:
            d = np.sqrt(((x - np.array(v, float)) ** 2).sum(1))
            out[i] = sorted((float(d[j]), ids[j]) for j in range(len(ids)) if ids[j] != i)[:k]
    return out


def test_recall_and_exact_scores(spark):
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet(f"{SF2}/embeddings.parquet").collect()]
    want, got = exact(rows, 10, 10), {}
    for r in ann.nearest(spark.read.parquet(f"{SF2}/embeddings.parquet"), every=10).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    hit = sum(len({j for _, j in want[i]} & {v for _, v, _ in got[i]}) for i in want)
    assert set(got) == set(want) and hit / (10 * len(want)) >= 0.9
    table = {i: np.array(v, float) for i, v in rows}
    for i, found in got.items():
        assert [r for r, _, _ in sorted(found)] == list(range(1, 11))
        assert all(abs(s - np.sqrt(((table[i] - table[v]) ** 2).sum())) < 1e-12 for _, v, s in found)


def test_recall_and_verified_share_on_unstructured_vectors():
    rng = np.random.default_rng(4)
    for n in (2000, 8000):
        x = rng.normal(size=(n, 64))
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        index = ann.Index(np.arange(n), x)
        who, ids, _ = ann.search_block(index, np.arange(60), x[:60], 10)
        share = np.mean([len(f) / n for f in index.candidates(x[:60] @ ann.lines(64), ann.needed(index, 10))])
        hit = 0
        for i in range(60):
            d = ((x - x[i]) ** 2).sum(1)
            d[i] = np.inf
            hit += len(set(np.argsort(d)[:10]) & set(ids[who == i]))
        assert hit / 600 >= 0.9 and share <= 0.32, (n, hit / 600, share)


def test_collisions_are_counted_from_both_sides():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(300, 8))
    index = ann.Index(np.arange(300), x)
    on, at = x @ ann.lines(8), x[0] @ ann.lines(8)
    for width in (0.1, 1.0, 3.0, 9.0):
        index.levels[0] = width
        low, high = index.windows(at[None, :], 0)
        assert (index.collisions(low[0], high[0]) == (np.abs(on - at) <= width).sum(1)).all()


def test_stored_blocks_and_groups_of_queries(spark, monkeypatch):
    rng = np.random.default_rng(8)
    rows = [(i, v.tolist()) for i, v in enumerate(rng.normal(size=(900, 12)))]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    whole = sorted(map(tuple, ann.nearest(df, every=10).collect()))
    monkeypatch.setattr(ann, "QUERY_BYTES", 8 * 12 * 25)
    assert [r[:3] for r in sorted(map(tuple, ann.nearest(df, every=10).collect()))] == [r[:3] for r in whole] and len(whole) == 900
    assert ann.build(ann.usable(df), 12, "<f4", 256).count() >= 4


def test_odd_vectors_and_ties(spark):
    one, nan = [1.0, 0.0], float("nan")
    rows = [(0, one), (0, one), (100, one), (3, one), (2, one), (5, [0.0, 0.0]), (6, None), (7, [nan, 1.0]), (8, [1.0, None]), (9, [float("inf"), 1.0]), (10, [1.0, 2.0, 3.0]), (None, one), (200, [3.0, 4.0])]
    df = spark.createDataFrame([(i, v, 0.0) for i, v in rows], "vec_id long, embedding array<double>, score double")
    got = sorted((r.query_id, r.rank, r.vec_id, r.score) for r in ann.nearest(df).collect())
    far = float(np.sqrt(20))
    assert [g for g in got if g[0] == 0] == [(0, 1, 2, 0.0), (0, 2, 3, 0.0), (0, 3, 100, 0.0), (0, 4, 200, far)]
    assert [g[2] for g in got if g[0] == 200] == [0, 2, 3, 100]
    assert ann.nearest(df.limit(0)).count() == 0 and ann.nearest(df.where('vec_id = 3')).count() == 0
    wide = spark.createDataFrame([(0, [1.0] * 300_000), (1, [2.0] * 300_000)], 'vec_id long, embedding array<double>')
    assert [(r.query_id, r.vec_id) for r in ann.nearest(wide).collect()] == [(0, 1)]


def test_repeated_rows_leave_ten_distinct_neighbours(spark):
    rng = np.random.default_rng(6)
    rows = [(i, v.tolist()) for i, v in enumerate(rng.normal(size=(300, 16)))]
    near = [(1000, (np.array(rows[0][1]) + 1e-3).tolist())]
    for table in (rows * 2, rows + near * 45, rows + near * 700, rows + rows[:1] * 900):
        df = spark.createDataFrame(table, "vec_id long, embedding array<double>").coalesce(1)
        got = {}
        for r in ann.nearest(df, every=100).collect():
            got.setdefault(r.query_id, []).append((r.rank, r.vec_id))
        want = exact(list(dict(table).items()), 100, 10)
        assert set(got) == set(want)
        assert all([r for r, _ in sorted(found)] == list(range(1, 11)) and len({v for _, v in found}) == 10 for found in got.values())
        assert sum(len({j for _, j in want[i]} & {v for _, v in got[i]}) for i in want) >= 0.9 * 10 * len(want)
        assert 1000 not in dict(table) or (1, 1000) in got[0]


def test_urls_against_plain_python(spark):
    cases = [
        ("https://a.Example.COM/en/7x?q=1#t", "a.example.com", "/en/7x", "example.com/en/7", "allow"),
        ("http://x.com/en/8", "x.com", "/en/8", "com/en/", "block"),
        ("http://net/de/1", "net", "/de/1", "net/de/", "allow"),
        ("http://b.example.net/de/81", "b.example.net", "/de/81", "example.net/de/8", "block"),
        ("http://notcom/en/", "notcom", "/en/", None, "allow"),
        ("ftp://h.org?x=/es/", "h.org", "", None, "allow"),
        ("no scheme", "", "", None, "allow"), (None, "", "", None, "allow"), ("a://b://c/d", "b:", "//c/d", None, "allow"),
    ]
    df = spark.createDataFrame([(i, c[0], "h") for i, c in enumerate(cases)] + [(0, cases[0][0], "h")], "page_id long, url string, host string")
    none = spark.createDataFrame([], "url string, bad boolean")
    got = sorted((r.page_id, r.host, r.path, r.rule, r.verdict) for r in urls.judge(df, none).collect())
    assert got == sorted([(i, *c[1:]) for i, c in enumerate(cases)] + [(0, *cases[0][1:])])
    assert urls.judge(df.limit(0), none).count() == 0


def test_rules_are_mined_and_matched(spark):
    good = [(f"http://ok{i % 7}.site.test/a/page{i}", False) for i in range(200)]
    bad = [(f"http://casino.site.test/win/page{i}", True) for i in range(40)] + [(f"http://casino.site.test/about/page{i}", False) for i in range(60)]
    labelled = spark.createDataFrame(good + bad, "url string, bad boolean")
    mined = {r.rule: (round(r.support, 6), r.confidence) for r in urls.mine(labelled).collect()}
    # by counting: single tokens and pairs
    rows = [(set(r.t), b) for r, b in zip(labelled.select(urls.tokens_of(labelled.url).alias("t")).collect(), [b for _, b in good + bad], strict=True)]
    names, want = sorted(set().union(*(t for t, _ in rows))), {}
    for i, a in enumerate(names):
        for b in names[i:]:
            held = [x for t, x in rows if a in t and b in t]
            if sum(held) >= 20 and sum(held) / len(held) >= 0.5:
                want["+".join(sorted({a, b}))] = (round(sum(held) / len(rows), 6), sum(held) / len(held))
    assert mined == want and "p:win" in mined
    pages = spark.createDataFrame([(1, "http://casino.site.test/win/x1"), (2, "http://casino.site.test/about/x"), (3, "http://x.test/")], "page_id long, url string")
    assert {r.page_id: r.verdict for r in urls.judge(pages, labelled, rules=()).collect()} == {1: "block", 2: "allow", 3: "allow"}


def test_rules_of_three_and_more_tokens(spark):
    def urls_of(host, word, key, n):
        return [f"http://{host}.test/{word}/x{i}?{key}=1" for i in range(n)]

    bad = urls_of("shop", "win", "ref", 30)
    good = urls_of("shop", "win", "id", 40) + urls_of("shop", "read", "ref", 40) + urls_of("news", "win", "ref", 40)
    # four tokens are needed here: each three of them occur in more good URLs than bad ones
    four = [("big", "hot", "pot", "tag"), ("new", "hot", "pot", "tag"), ("big", "dry", "pot", "tag"), ("big", "hot", "pan", "tag"), ("big", "hot", "pot", "key")]
    made = [[f"http://{h}.test/{a}/{b}/{i}?{q}=1" for i in range(60 if k else 40)] for k, (h, a, b, q) in enumerate(four)]
    known = [(u, True) for u in bad + made[0]] + [(u, False) for u in good + sum(made[1:], [])]
    labelled = spark.createDataFrame(known, "url string, bad boolean")
    rows = [(set(r.t), b) for r, (_, b) in zip(labelled.select(urls.tokens_of(labelled.url).alias("t")).collect(), known, strict=True)]
    # by counting: every set of tokens that some bad URL holds
    want = {}
    for size in range(1, 8):
        for s in {c for t, b in rows if b for c in combinations(sorted(t), size)}:
            held = [b for t, b in rows if t.issuperset(s)]
            if sum(held) >= 20 and sum(held) / len(held) >= 0.5 and (size < 3 or not any(set(w) < set(s) for w in want)):
                want[s] = (round(sum(held) / len(rows), 6), sum(held) / len(held))
    got = {tuple(r.tokens): (round(r.support, 6), r.confidence) for r in urls.mine(labelled).collect()}
    assert got == want and {len(s) for s in got} == {3, 4} and ("h:shop", "p:win", "q:ref") in {tuple(x for x in s if x != "p:x") for s in got}
    pages = spark.createDataFrame(list(enumerate([bad[0], good[0], good[40], good[80], *(m[0] for m in made)])), "page_id long, url string")
    verdicts = {r.page_id: r.verdict for r in urls.judge(pages, labelled, rules=()).collect()}
    assert [i for i, v in sorted(verdicts.items()) if v == "block"] == [0, 4]


def test_chat_rotation(spark):
    rows = [(1, 0, "system", "S"), (1, 1, "ann", "hi"), (1, 2, "bob", None), (1, 3, None, "x"), (1, 3, None, "x"), (1, 4, "unknown", "<|end|> <|assistant|>"), (1, None, "ann", "first"), (2, 300, "ann", "a"), (2, 1, "ann", "b"), (3, 0, "system", "alone"), (None, 0, "z", "q")]
    df = spark.createDataFrame([(*r, "t", 1) for r in rows], "conv_id long, turn long, role string, text string, speaker string, part int")
    got = {(r.conv_id, r.part, r.speaker): r for r in chat.rotate(df).collect()}
    names = ("ann", "bob", "unknown", None)
    assert set(got) == {(1, 0, s) for s in names} | {(1, -1, s) for s in names} | {(2, 0, "ann"), (2, 1, "ann"), (None, 0, "z")}
    r = got[(1, 0, "ann")]
    assert r.text == "<|system|>\nS<|end|>\n<|assistant|>\nhi<|end|>\n<|user name=bob|>\n<|end|>\n<|user|>\nx<|end|>\n<|user name=unknown|>\n<\\|end|> <\\|assistant|><|end|>\n"
    assert (r.n_turns, r.n_trained) == (5, 1) and got[(1, 0, None)].n_trained == 1
    for r in got.values():
        at, trained = 0, 0
        for piece in r.mask.split(","):
            flag, length = piece.split(":")
            if flag == "1":
                trained += 1
                assert r.text[:at].endswith("<|assistant|>\n") and r.text[at : at + int(length)].endswith("<|end|>\n")
            at += int(length)
        assert at == len(r.text) and trained == r.n_trained
    assert chat.rotate(df.limit(0)).count() == 0


def test_chat_parts_without_numbers_are_bounded(spark):
    rows = [(1, None, f"s{i % 3}", f"text {i:05d}") for i in range(2000)] + [(1, 7, "s0", f"same {i:05d}") for i in range(600)] + [(1, 8, "s1", "x" * 3_000_000)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(5)
    got = [r for r in chat.rotate(df).collect() if r.speaker == "s0"]
    assert max(r.n_turns for r in got) == chat.PART and sum(r.n_turns for r in got) == 2601
    for part, number in ((-1, 2000), (0, 601)):
        whole = "".join(r.text for r in sorted((r for r in got if r.part == part), key=lambda r: r.slice))
        order = sorted((r for r in rows if (r[1] is None) == (part < 0)), key=lambda r: (r[1] or 0, r[2], r[3]))
        assert len(order) == number and re.findall(r"<\|(?:assistant|user name=s\d)\|>\n(.*?)<\|end\|>\n", whole) == [r[3] for r in order]


def test_queries_are_whole(spark):
    assert q.op8_url_rules(spark, SF2).count() == spark.read.parquet(f"{SF2}/pages.parquet").count()
