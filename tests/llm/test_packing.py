import random
import zlib
from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from relgraph.llm import packing


def check(rows, texts):
    from relgraph._tokenizer_assets import path
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path("byte_bpe_50k.json"))
    seen, bins = {}, {}
    for r in rows:
        seen.setdefault(r.doc_id, []).append(r)
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert set(seen) == set(texts)
    for doc, parts in seen.items():
        ids = t.encode(texts[doc] or "", add_special_tokens=False).ids + [2]
        parts.sort(key=lambda r: r.piece)
        assert [p.piece for p in parts] == list(range(-(-len(ids) // 1024)))
        at = 0
        for p in parts:
            assert p.start == at and 0 < p.length <= 1024 and (p.piece == 0 or p.length == 1024)
            assert p.ids_crc32 == zlib.crc32(np.array(ids[at : at + p.length], "<u4").tobytes())
            at += p.length
        assert at == len(ids)
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    return len(bins), max(-(-sum(r.length for r in rows) // 1024), sum(r.length > 512 for r in rows))


def test_pieces_and_sequences(spark):
    rng = random.Random(2)
    texts = {i: "".join(rng.choices("abc dé\n\t #'sll1234ö漢😀 ", k=rng.choice([1, 5, 40, 400, 3000]))) for i in range(120)}
    texts |= {500: None, 501: "", 502: "<|endoftext|> x <|endoftext|>", 503: "it's we'll  \n\n a   "}
    df = spark.createDataFrame([(i, t, 1, "x") for i, t in texts.items()], "doc_id long, text string, length int, turn string").repartition(4)
    n, least = check(packing.pack(df).collect(), texts)
    assert n <= 1.15 * least + 1
    assert packing.pack(df.limit(0)).count() == 0


def test_query_and_pipeline_give_the_ids_of_the_json_file(spark, tmp_path):
    from relgraph._tokenizer_assets import path
    from tokenizers import Tokenizer

    import corpus_pipeline
    from relgraph.llm import queries

    t = Tokenizer.from_file(path("byte_bpe_50k.json"))
    assert packing.encoder().added == ["<|endoftext|>"]
    rng = random.Random(5)
    texts = {i: "".join(rng.choices(["<|endoftext|>", "<|", "endoftext", "|>", " ", "  ", "\n", "ab", "é", "'s", "12"], k=rng.choice([1, 3, 30, 900]))) for i in range(80)}
    texts |= {100: "ab <|endoftext|> cd", 101: "<|endoftext|>" * 2000, 102: "a<|endoftext|><|endoftext", 103: "plain", 104: ""}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    df.write.parquet(f"{tmp_path}/documents.parquet")
    assert t.encode(texts[100], add_special_tokens=False).ids == [397, 220, 50256, 22927]
    for out in (queries.op10_packing(spark, str(tmp_path)), corpus_pipeline.packing_stage(spark, df, str(tmp_path))):
        seen = {}
        for r in out.collect():
            seen.setdefault(r.doc_id, []).append((r.start, r.length, r.ids_crc32))
        assert set(seen) == set(texts)
        for doc, parts in seen.items():
            ids = np.array(t.encode(texts[doc], add_special_tokens=False).ids + [2], "<u4")
            assert sum(n for _, n, _ in parts) == len(ids)
            assert all(crc == zlib.crc32(ids[at : at + n].tobytes()) for at, n, crc in parts)


def test_repeated_rows_are_packed_as_often(spark):
    df = spark.createDataFrame([(1, "a b c")] * 5 + [(None, "x")], "doc_id long, text string")
    rows = packing.pack(df).collect()
    assert len(rows) == 6 and len({(r.sequence_id, r.offset) for r in rows}) == 6
    same = spark.range(20000).selectExpr("cast(null as long) as doc_id", "'a b' as text", "1 as task", "2L as turn").repartition(5)
    places = [(r.sequence_id, r.offset) for r in packing.pack(same).collect()]
    assert len(places) == len(set(places)) == 20000 and max(o for _, o in places) == 1020 and len({s for s, _ in places}) == -(-20000 // 341)


def test_a_very_long_text(spark):
    text = "word12 " * 300_000
    check(packing.pack(spark.createDataFrame([(1, text), (2, "a")], "doc_id long, text string")).collect(), {1: text, 2: "a"})


def test_both_forms_of_the_vocabulary_are_compared():
    bpe = packing.Encoder(packing.VOCABULARY, packing.RANKS)
    assert bpe.plain("a b") and not bpe.plain("a <|endoftext|>")
    bpe.fast = type("Wrong", (), {"encode_to_numpy": lambda self, text, **k: np.array([1])})()
    with pytest.raises(ValueError):
        bpe.compare("some words")
    assert packing.Encoder(packing.VOCABULARY, None).encode("a b").tolist() == bpe.by_json("a b").tolist()


def one_by_one(counts, size):
    """Sequences of best fit from the longest down, piece by piece."""
    gaps: list[int] = []
    for length in sorted(counts, reverse=True):
        for _ in range(counts[length]):
            fits = [g for g in gaps if g >= length]
            if fits:
                gaps.remove(min(fits))
            gaps.append((min(fits) if fits else size) - length)
    return len(gaps)


def placed(rows, size):
    """Checks placements, and gives the pieces of each length."""
    fill, ranks = {}, {}
    for length, rank, many, seq, each, gap in rows:
        for k in range(many * each):
            ranks.setdefault(length, []).append(rank + k)
            fill.setdefault(seq + k % many, []).append((size - gap + k // many * length, length))
    for parts in fill.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= size
    assert all(sorted(r) == list(range(len(r))) for r in ranks.values())
    return {length: len(r) for length, r in ranks.items()}, len(fill)


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 50), min_size=1, max_size=20))
def test_a_sweep_gives_the_successor(counts):
    """Every placement of a sweep takes the smallest gap that holds its length, and the longest is served first."""
    rng, size = random.Random(str(counts)), 64
    gaps = {rng.randint(1, size): rng.randint(1, 30) for _ in range(12)}
    for least in (1, 9):
        counts = {v: n for v, n in counts.items() if v >= least}
        gaps = {g: n for g, n in gaps.items() if g >= least}
        rows = [(packing.ITEM, v, 0, n) for v, n in counts.items()] + [(packing.GAP, g, 1000 * g, n) for g, n in gaps.items()]
        out, left, kept = packing.sweep(rows, least)
        free = dict(gaps)
        for length, _, many, _, each, gap in out:
            assert gap == min(g for g, n in free.items() if n and g >= length) and each <= gap // length
            free[gap] -= many
            if gap - each * length:
                free[gap - each * length] = free.get(gap - each * length, 0) + many
        assert [o[0] for o in out] == sorted((o[0] for o in out), reverse=True)
        assert Counter({g: n for g, n in free.items() if n}) == sum((Counter({g: n}) for g, _, n in kept), Counter())
        assert all(not any(n and g >= length for g, n in free.items()) for length, _, _ in left)
        assert sum(m * e for _, _, m, _, e, _ in out) + sum(n for _, _, n in left) == sum(counts.values())


def test_supersteps_pack_as_well_as_best_fit(spark):
    rng = random.Random(4)
    cases = [
        {rng.randint(1, 64): rng.randint(1, 40) for _ in range(40)},
        {length: 30 for length in range(20, 28)},
        {3: 500, 4: 300, 5: 1},
        {64: 3, 33: 10, 32: 10, 31: 10, 1: 40},
    ]
    for counts in cases:
        made = packing.plan(spark.createDataFrame(list(counts.items()), "length long, n long"), 64)
        sequences = made[-1].where(f"kind = {packing.COUNT}").first().n
        rows = [tuple(r) for m in made for r in m.where(f"kind = {packing.PLACED}").select("value", "first", "n", "seq", "each", "gap").collect()]
        assert placed(rows, 64) == (counts, sequences) and len(made) <= 13
        assert sequences <= 1.03 * one_by_one(counts, 64) + 1
