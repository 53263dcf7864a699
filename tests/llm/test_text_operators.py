"""Rules, classifier, language, licenses: against plain Python on small inputs."""

import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from relgraph.llm import langid, licenses, quality_crf, quality_rules, textkit
from relgraph.llm import queries as q
from relgraph.llm.textkit import blocks
from tests.conftest import SF2

WORD = r"[^\x20\x09-\x0D]+"
texts = st.text(st.sampled_from(list("aAbé漢😀# \n\t|.!1\x0b\u00a0")), max_size=60)


def covered(words, n):
    seen = Counter(tuple(words[i : i + n]) for i in range(len(words) - n + 1))
    return {i + k for i in range(len(words) - n + 1) if seen[tuple(words[i : i + n])] > 1 for k in range(n)}


def plain(text):
    words, lines, dup, dup_chars = re.findall(WORD, text), set(), 0, 0
    for line in text.split("\n"):
        if re.search(WORD, line):
            if line in lines:
                dup += 1
                dup_chars += sum(map(len, re.findall(WORD, line)))
            lines.add(line)
    out = {"n_words": len(words), "word_chars": sum(map(len, words)), "n_symbols": len(re.findall("[#*$%&|<>]", text)), "n_dup_lines": dup, "dup_line_chars": dup_chars, "n_repeat_words": len(covered(words, 3))}
    return out | {f"dup_{n}gram_chars": sum(len(words[i]) for i in covered(words, n)) for n in range(5, 11)}


@settings(max_examples=120, deadline=None)
@given(st.lists(st.one_of(st.none(), texts), min_size=1, max_size=6), st.integers(1, 40))
def test_repetition_measures(column, limit):
    got = [quality_rules.measure(b) for b in textkit.blocks(pa.array(column, pa.string()), limit)]
    for key in got[0]:
        assert np.concatenate([g[key] for g in got]).tolist() == [plain(t or "")[key] for t in column]


def test_rules_keep_and_reject(spark):
    rng = random.Random(1)
    clean = " ".join(str(rng.random()) for _ in range(80))
    block = " ".join(str(rng.random()) for _ in range(30))
    rows = [(1, clean), (2, "a b c"), (3, "x " * 100), (4, None), (5, ""), (6, clean), (6, clean), (7, f"{clean[:300]}\n{block}\n{block}\n{block}")]
    df = spark.createDataFrame([(i, t, "k") for i, t in rows], "doc_id long, text string, kept string")
    got = [(r.doc_id, r.base_failed, r.kept) for r in quality_rules.rate(df).collect()]
    kept = sorted(i for i, _, k in got if k)
    assert kept == [1, 6, 6] and {i for i, f, _ in got if f} >= {2, 3, 4, 5}
    assert sorted(r.doc_id for r in quality_rules.filter_documents(df).collect()) == kept
    assert quality_rules.filter_documents(df).schema == df.schema and quality_rules.rate(df.limit(0)).count() == 0


def test_rules_query_is_whole(spark):
    from pyspark.sql import functions as F

    got = {r.doc_id: r for r in q.op5_quality_rules(spark, SF2).collect()}
    docs = spark.read.parquet(f"{SF2}/documents.parquet").collect()
    assert len(got) == len(docs)
    for d in docs:
        p, r = plain(d.text or ""), got[d.doc_id]
        assert all(r[c] == p[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"))
    assert F is not None


def test_chain_sums_match_enumeration():
    rng = np.random.default_rng(0)
    row = np.array([0, 0, 0, 1, 2, 2, 2, 2])
    odds, moves = rng.normal(size=8), rng.normal(size=(2, 2))
    good, pairs, z = quality_crf.chain(odds, moves, row)
    want_good, want_pairs, want_z = np.zeros(8), np.zeros((2, 2)), 0.0
    for r in range(3):
        at = np.flatnonzero(row == r)
        total, g, p = 0.0, np.zeros(len(at)), np.zeros((2, 2))
        for code in range(2 ** len(at)):
            y = [(code >> i) & 1 for i in range(len(at))]
            w = np.exp(sum(odds[a] * v for a, v in zip(at, y)) + sum(moves[a, b] for a, b in zip(y, y[1:])))
            total += w
            g += w * np.array(y)
            for a, b in zip(y, y[1:]):
                p[a, b] += w
        want_good[at], want_pairs, want_z = g / total, want_pairs + p / total, want_z + np.log(total)
    assert np.allclose(good, want_good) and np.allclose(pairs, want_pairs) and np.isclose(z, want_z)


def test_classifier_holds_out(spark):
    got = {r.doc_id: r for r in q.op2_quality_crf(spark, SF2).collect()}
    labels = [r for r in spark.read.parquet(f"{SF2}/labels.parquet").collect() if got[r.doc_id].held_out]
    assert len(got) == 1000 and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got.values())
    assert np.mean([got[r.doc_id].predicted == r.quality for r in labels]) > 0.95


def test_classifier_cases(spark):
    docs = spark.createDataFrame([(1, None, 1), (2, "", 2), (3, " \n ", 3), (3, " \n ", 3), (4, "a b", 4)], "doc_id long, text string, quality int")
    none = spark.createDataFrame([(1, None), (2, 7)], "doc_id long, quality int")
    field = quality_crf.fit(docs, none)
    assert [r.score for r in quality_crf.score(docs, field).collect()] == [0.5] * 5
    assert quality_crf.score(docs.limit(0), field).count() == 0


def test_long_documents_teach(spark):
    rng = random.Random(2)
    good = lambda n: "\n".join(" ".join(rng.choice(["the", "river", "runs", "slowly", "home"]) for _ in range(9)) + "." for _ in range(n))
    bad = lambda n: "\n".join("$$ !!! buy # " * 3 for _ in range(n))
    docs = spark.createDataFrame([(i, good(1500) if i % 2 else bad(1500), "q", 1) for i in range(8)] + [(100, good(5), "q", 1), (101, bad(5), "q", 1)], "doc_id long, text string, good string, x int")
    labels = spark.createDataFrame([(i, i % 2) for i in range(8)], "doc_id long, quality int")
    field = quality_crf.fit(docs, labels, per_class=20)
    got = {r.doc_id: r.score for r in quality_crf.score(docs, field).collect()}
    assert got[100] > 0.8 and got[101] < 0.2 and all((got[i] > 0.5) == bool(i % 2) for i in range(8))
    assert quality_crf.fit(docs.limit(0), labels).prior == 0.5


def test_document_score_against_plain_python():
    """Line evidence, the sums over both states of all lines, and the mean weighted by characters, with loops alone."""
    texts = ["One line here.\nOne line here.\n\n  $$ !! x\nthe end, then", "a", None, " \n", "Über Ähre\n12 12 12\nA|B"]
    rng = np.random.default_rng(5)
    field = quality_crf.Field(rng.normal(size=3 * quality_crf.N_OWN + 1), rng.normal(size=(2, 2)), 0.3)
    got = np.concatenate([quality_crf.score_block(b, field) for b in blocks(pa.array(texts, pa.string()))])
    for text, score in zip(texts, got, strict=True):
        lines = [x for x in (text or "").split("\n") if re.search(WORD, x)]
        if not lines:
            assert score == 0.3
            continue
        own, seen, words_of = [], set(), Counter()
        every = re.findall(WORD, re.sub("[A-Z]", lambda m: m[0].lower(), "\n".join(lines)))
        for i in range(len(every) - 2):
            words_of[tuple(every[i : i + 3])] += 1
        at = 0
        for line in lines:
            body = line.strip(" \t\x0b\x0c\r").encode()
            words = [w.encode() for w in re.findall(WORD, line)]
            low = [w.lower() if w.isascii() else re.sub(b"[A-Z]", lambda m: m[0].lower(), w) for w in words]
            size, n, total = len(body), len(words), sum(map(len, words))
            f = [sum(bool(c[x]) for x in body) / size for c in quality_crf.CLASSES]
            f += [min(total / n, 20) / 10, min(np.std([len(w) for w in words]), 10) / 5, min(np.log1p(n), 7) / 3, min(np.log1p(size), 9) / 4]
            f.append(sum(a == b for a, b in zip(low, low[1:])) / n)
            f.append(sum(low.count(w) > 1 for w in low) / n)
            f.append(sum(at + i + 3 <= len(every) and words_of[tuple(every[at + i : at + i + 3])] > 1 for i in range(n)) / n)
            key = re.sub(b"[A-Z]", lambda m: m[0].lower(), body)
            f += [key in seen, sum(65 <= w[0] <= 90 for w in words) / n, chr(words[-1][-1]) in ".!?:;\"')", sum(len(w) == 1 for w in words) / n]
            seen.add(key)
            own.append(([float(v) for v in f], size))
            at += n
        none = [0.0] * quality_crf.N_OWN
        odds = [np.dot(np.array([*own[i][0], *(own[i - 1][0] if i else none), *(own[i + 1][0] if i + 1 < len(own) else none), 1.0], np.float32).astype(float), field.weights) for i in range(len(own))]
        z, good = 0.0, np.zeros(len(own))
        for code in range(2 ** len(own)):
            y = [(code >> i) & 1 for i in range(len(own))]
            w = np.exp(sum(o * v for o, v in zip(odds, y)) + sum(field.moves[a, b] for a, b in zip(y, y[1:])))
            z += w
            good += w * np.array(y)
        assert abs(score - np.average(good / z, weights=[s for _, s in own])) < 1e-5


def test_language_prediction_against_plain_python(spark, monkeypatch):
    rng = random.Random(3)
    pools = {"aa": "abcde", "bb": "defgh", "cc": "äöüab", "dd": "xyzab", "ee": "αβγδ"}
    make = lambda pool, n: " ".join("".join(rng.choices(pool, k=rng.randint(2, 5))) for _ in range(n))
    rows = [(i, make(pools[x], 12), x) for i, x in enumerate(list(pools) * 6)] + [(90, "", "aa"), (91, "Abc dE", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")

    def bundle(text):
        low = [" "] + list(re.sub(r"[^a-zα-ωäöü]+", " ", text.lower()))
        low = low if low[1:2] != [" "] else low[1:]
        one = {c: langid.letter_vectors(np.array([ord(c) if c != " " else 0]))[0].astype(float) for c in set(low)}
        return sum((np.roll(one[a], 2) * np.roll(one[b], 1) * one[c] for a, b, c in zip(low, low[1:], low[2:])), np.zeros(langid.SIZE))

    proto = {x: sum(bundle(t) for _, t, y in rows if x == y) for x in pools}
    cosine = lambda a, b: float(a @ b / max(np.linalg.norm(a) * np.linalg.norm(b), 1e-12))
    learnt = langid.prototypes(df)
    assert learnt[0] == sorted(pools) and all(np.array_equal(learnt[1][i], proto[x]) for i, x in enumerate(learnt[0]))
    for languages in (4096, 2):  # all at once, and in passes
        monkeypatch.setattr(langid, "LANGUAGES", languages)
        for r in langid.predict(df, learnt).collect():
            text = rows[[i for i, _, _ in rows].index(r.doc_id)][1]
            best = max(round(cosine(bundle(text), p), 6) for p in proto.values())
            want = ("und", 0.0) if not text else (min(x for x, p in proto.items() if round(cosine(bundle(text), p), 6) == best), max(0.0, best))
            assert r.lang_pred == want[0] and abs(r.score - want[1]) < 2e-6
    assert langid.predict(df.limit(0), learnt).count() == 0


def test_language_holds_out(spark):
    got = {r.doc_id: r for r in q.op3_language(spark, SF2).collect()}
    docs = spark.read.parquet(f"{SF2}/documents.parquet").collect()
    held = [d for d in docs if got[d.doc_id].held_out]
    assert len(got) == len(docs) and np.mean([got[d.doc_id].lang_pred == d.lang for d in held]) > 0.9


def test_language_cases_and_bundles(spark):
    rows = [(1, "der die das und", "de"), (2, "the and of this", "en"), (3, None, "de"), (4, "123 !?", "en"), (5, "und das", None), (6, "", "de")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    learnt = langid.prototypes(df)
    got = {r.doc_id: (r.lang_pred, r.score) for r in langid.predict(df, learnt).collect()}
    assert got[1][0] == "de" and got[2][0] == "en" and got[5][0] == "de"
    assert got[3] == got[4] == got[6] == ("und", 0.0)
    nothing = langid.predict(df, langid.prototypes(df.where("lang is null"))).collect()
    assert {r.lang_pred for r in nothing} == {"und"}
    # a bundle is the plain sum of bound, permuted letter vectors
    block = next(textkit.blocks(pa.array(["Ab c"])))
    _, _, vectors, n = next(langid.bundles(block))
    one = {c: langid.letter_vectors(np.array([ord(c) if c != " " else 0]))[0].astype(float) for c in "abc "}
    want = sum(np.roll(one[x], 2) * np.roll(one[y], 1) * one[z] for x, y, z in [" ab", "ab ", "b c"])
    assert n[0] == 3 and np.array_equal(vectors[0], want)


def base_of(text):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
    hits = [(i, label) for p, label in licenses.BASE.items() for k in [p.split()] for i in range(len(words) - len(k) + 1) if words[i : i + len(k)] == k]
    places = [i for i, _ in hits]
    return len(words), len(hits), min(places, default=None), max(places, default=None), ",".join(sorted({x for _, x in hits}))


@pytest.mark.parametrize("rows", [[
    (1, "Under the MIT License. under  THE mit-license!"), (2, None), (3, ""), (4, "CC BY NC cc by nc"), (5, "apache license, version 2.0 é under the mit licenses"),
    (6, "x " * 70_000 + "under the mit license"), (7, "under the mit license"), (7, "under the mit license"),
    (8, "Permission is hereby granted, free of charge, to any person obtaining one copy of this software and associated documentation files"),
]])
def test_licenses_small(spark, rows):
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, label string").repartition(3)
    got = licenses.scan(df).collect()
    assert sorted((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in got if r.n_base) == sorted((i, *base_of(t)) for i, t in rows if base_of(t)[1])
    assert len(got) == len(rows) and next(r for r in got if r.doc_id == 8).labels == "mit" and licenses.scan(df.limit(0)).count() == 0


def covers(text):
    """For each notice the largest share of its words in matched triples near one diagonal, by plain Python."""
    words, out = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")), {}
    for notice, label in licenses.NOTICES.items():
        t = notice.split()
        hits = [(p - a, a) for p in range(len(words) - 2) for a in range(len(t) - 2) if words[p : p + 3] == t[a : a + 3]]
        best = max((len({a + k for x, a in hits if abs(x - line) <= licenses.DRIFT for k in range(3)}) / len(t) for line, _ in hits), default=0)
        if best >= licenses.MIN_COVER:
            out[label] = max(best, out.get(label, 0))
    return out


def test_license_labels_against_plain_python(spark):
    rng = random.Random(11)
    notices, texts = list(licenses.NOTICES), []
    full = notices[0].split()
    texts.append(" ".join(full + full[-3:] * 6))  # what follows a notice does not undo it
    texts.append(" ".join(full[:4] * 9 + full + full[:5] * 5))
    for _ in range(60):
        words = []
        for notice in rng.sample(notices, 2):
            part = [w for w in notice.split() if rng.random() > rng.choice([0, 0.05, 0.2])]
            part = [x for w in part for x in ([rng.choice("abcd"), w] if rng.random() < 0.05 else [w])]
            words += rng.choices(["any", "the", "mit", "x", "license"], k=rng.choice([0, 3, 60])) + part * rng.choice([1, 1, 3])
        texts.append(" ".join(words))
    texts.append(" ".join(["x"] * (licenses.TILE - 5) + full + ["y"] * 20))  # over the border of a tile
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in licenses.scan(df).collect():
        want = covers(texts[r.doc_id])
        assert set(filter(None, r.labels.split(","))) - set(r.base_labels.split(",")) | {x for x in want} == set(want) | set()
        assert set(want) <= set(r.labels.split(",")) and (r.n_base or abs(r.score - max(want.values(), default=0)) < 1e-12)
    got = {r.doc_id: r.labels for r in licenses.scan(df).collect()}
    assert got[0] == "mit" and "mit" in got[1].split(",") and got[len(texts) - 1] == "mit"


def test_licenses_whole_table(spark):
    got = {r.doc_id: r for r in q.op6_licenses(spark, SF2).collect()}
    docs = spark.read.parquet(f"{SF2}/documents.parquet").collect()
    assert len(got) == len(docs)
    for d in docs:
        r = got[d.doc_id]
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == base_of(d.text)
        assert set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1


def test_bundles_of_very_many_windows():
    rng = np.random.default_rng(3)
    texts = ["".join(map(chr, rng.integers(0x4E00, 0x9FA5, n))) for n in (30000, 700)] + ["to be or not to be", "", None, "a"]
    whole = [v for b in blocks(pa.array(texts)) for _, _, vs, _ in langid.bundles(b) for v in vs]
    for text, got in zip(texts, whole, strict=True):
        low = [0, *map(ord, text or "")] if text else []
        low = [c if chr(c).isalpha() else 0 for c in low]
        want = np.zeros(langid.SIZE)
        one = {c: langid.letter_vectors(np.array([c]))[0].astype(float) for c in set(low)}
        for a, b, c in zip(low, low[1:], low[2:], strict=False):
            want += np.roll(one[a], 2) * np.roll(one[b], 1) * one[c]
        assert (got == want).all()
