"""The pipeline's stages against plain Python on the whole small table."""

import numpy as np

from relgraph.llm import dedup, mixing, packing, quality_crf, quality_rules
from relgraph.llm.queries import learnable_labels
from relgraph.plans.storage import cut
from tests.conftest import SF2
from tests.llm.test_dedup import brute


def test_stages_on_all_that_is_kept(spark):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "quality_classifier", "near_duplicates", "mixing", "packing"]
    docs = spark.read.parquet(f"{SF2}/documents.parquet")
    held = [docs]
    for _, stage in corpus_pipeline.STAGES:
        held.append(cut(stage(spark, held[-1], SF2)))
    for df in held[1:-1]:
        assert df.columns == docs.columns
    ids = [sorted(r.doc_id for r in df.select("doc_id").collect()) for df in held]
    assert ids[1] == sorted(r.doc_id for r in quality_rules.rate(held[0]).where("kept").collect())
    field = quality_crf.fit(docs, learnable_labels(spark, SF2))
    assert ids[2] == sorted(r.doc_id for r in quality_crf.score(held[1], field).where("score >= 0.5").collect())
    kept = {i for i, _, _, k in brute([(r.doc_id, r.text) for r in held[2].collect()]) if k}
    assert ids[3] == sorted(kept)
    copies = {r.doc_id: r.copies for r in mixing.mix(held[3]).collect()}
    assert ids[4] == sorted(i for i, n in copies.items() for _ in range(n))
    good = {r.doc_id for r in spark.read.parquet(f"{SF2}/labels.parquet").where("quality = 1").collect()}
    assert len(good & set(ids[1]) & set(ids[2])) > 0.98 * len(good & set(ids[1]))
    rows = held[5].collect()
    assert len(rows) == packing.pieces(held[4]).count()
    per = {}
    for r in rows:
        per.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in per.values():
        assert [o for o, _ in sorted(parts)] == list(np.cumsum([0, *[n for _, n in sorted(parts)]])[:-1]) and sum(n for _, n in parts) <= 1024
    assert dedup.BAND_ROWS * 56 == dedup.BUCKETS


def test_stages_take_an_empty_table(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF2}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = cut(stage(spark, docs, SF2))
        assert docs.count() == 0


def test_stages_take_odd_rows(spark, tmp_path):
    """Nulls in every column, empty and very long texts, repeated rows, missing doc_ids and clashing names."""
    import random

    import corpus_pipeline

    rng = random.Random(3)
    text = lambda n: " ".join(f"word{rng.randint(0, 5000)}" for _ in range(n)) + "."
    same, long = text(90), text(120_000)
    rows = [(1, same, "en", "a"), (1, same, "en", "a"), (2, same + " end", None, None), (None, same, "en", "a"), (None, None, None, None), (4, "", "en", "b"), (5, long, "en", "b"), (6, None, "de", "b")]
    rows += [(10 + i, text(100), "en", rng.choice(["a", "b", None])) for i in range(30)]
    names = "doc_id long, text string, lang string, source string, n_chars long, `_kept` long, `_mix_size` string, row string, copies int, doc string, length int, task int"
    docs = spark.createDataFrame([(*r, 1, 2, "x", "y", 3, "z", 4, 5) for r in rows], names)
    spark.createDataFrame([(i, i % 2, 0) for i in range(0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    held = [spark.read.parquet(f"{tmp_path}/documents.parquet")]
    for _, stage in corpus_pipeline.STAGES:
        held.append(cut(stage(spark, held[-1], str(tmp_path))))
    for df in held[1:-1]:
        assert df.columns == docs.columns
    ids = [sorted(str(r.doc_id) for r in df.select("doc_id").collect()) for df in held]
    clean = sorted([str(r[0]) for r in rows if r[1] and len(r[1].split()) >= 50])
    assert ids[1] == ids[2] == clean  # nothing is labelled: every score is one half
    assert ids[3] == sorted(set(clean) - {"2"})
    assert "None" in ids[3] and "5" in ids[5]
    assert sum(1 for r in held[5].collect() if r.doc_id == 5) >= 100 * ids[4].count("5")
