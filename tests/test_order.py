from relgraph.operators.order import numbered
from relgraph.plans import storage


def test_numbers_follow_the_order(spark):
    df = spark.createDataFrame([((i * 7919) % 1009, i % 3) for i in range(1009)], "a long, b long").repartition(6)
    got = sorted((r.number, r.a) for r in numbered(df, "a").collect())
    assert got == [(i, i) for i in range(1009)]
    assert numbered(df.limit(0), "a").count() == 0


def test_a_cluster_needs_a_shared_folder(spark, monkeypatch):
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        conf = spark.conf
        sparkContext = Context()

    if spark.conf.get("spark.checkpoint.dir", None):
        return
    try:
        storage.shared_dir(Session())
    except RuntimeError as e:
        assert "spark.checkpoint.dir" in str(e)
    else:
        raise AssertionError("a local folder was made up")


def test_what_is_left_can_be_cleared(spark):
    import os

    kept, gone = storage.cut(spark.range(3)), storage.cut(spark.range(3))
    storage.drop(gone)
    path = kept.table_path.removeprefix("file:")
    assert os.path.isdir(path) and gone.table_path not in storage._written
    mine = set(storage._written)
    try:
        storage._written.clear()
        storage._written.add(kept.table_path)
        assert storage.clear(spark) == 1 and not os.path.isdir(path)
    finally:
        storage._written.update(mine - {kept.table_path})
