import random

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from relgraph.algos import classes, components, groups, ranking, structure, traversal
from relgraph.baselines import recursion
from relgraph.model import Graph
from relgraph.plans.loop import Stats
from relgraph.sources import graphs
from tests.conftest import SF


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.fixture(scope="module")
def both(spark):
    """The same graph as memberships and as edges."""
    rng = random.Random(5)
    sets = [rng.sample(range(40), rng.choice([2, 2, 3, 5, 9])) for _ in range(16)]
    sets += [sets[3][:2], sets[4], [50, 51, 52], [50, 51]]
    of = spark.createDataFrame([(i, k) for k, ids in enumerate(sets) for i in ids], "id long, grp long")
    weight = {}
    for ids in sets:
        for a in ids:
            for b in ids:
                if a != b:
                    weight[a, b] = weight.get((a, b), 0) + 1
    return of, Graph.of(spark.createDataFrame([(a, b, w) for (a, b), w in weight.items()], "src long, dst long, ew long"), False).held()


@pytest.mark.parametrize("order", ["min", "max"])
def test_independent_sets_without_edges(both, order):
    of, g = both
    mine, other = Stats(), Stats()
    assert rows(groups.independent_set(of, 7, order, mine)) == rows(structure.independent_set(g, 7, order, other))
    assert mine.iterations == other.iterations


def test_keywords_without_edges(spark, both):
    of, g = both
    masks = spark.createDataFrame([(i, 1 << i % 3) for i in range(0, 40, 5)], "id long, mask long")
    for depth in (1, 3):
        assert rows(groups.keyword_roots(of, masks, 3, depth)) == rows(structure.keyword_roots(g, masks, 3, depth))


def test_documents_meet_over_lines(spark):
    """Memberships and stars have the nodes and components of the edges, and grow with the lines alone."""
    g, of, stars = graphs.doc_line(spark, SF).held(), graphs.shared_lines(spark, SF), graphs.line_stars(spark, SF).held()
    assert rows(of.select("id")) == rows(g.nodes.select("id")) == rows(stars.nodes.select("id"))
    assert rows(traversal.weak_components(stars)) == rows(traversal.weak_components(g)) == rows(components.star_components(stars.edges, "src", "dst"))
    assert stars.edges.count() <= 2 * of.count()


def test_classes_of_twins(both):
    """Every result on classes is that on edges; fewer pairs are held."""
    of, g = both
    c = classes.twins(of)
    assert c.pairs.count() < g.edges.count()
    assert rows(classes.expand(c.pairs, c.members)) == rows(g.edges.select("src", "dst"))
    assert rows(classes.degree_distribution(c)) == rows(structure.degree_distribution(g.edges))
    assert rows(classes.core_numbers(c).join(c.members, "class").select("id", "core")) == rows(structure.core_numbers(g))
    assert rows(classes.triangle_count(c)) == {(structure.triangle_count(g),)}
    assert rows(classes.kcore_pairs(c, 8)) == rows(structure.kcore(g, 8))
    assert rows(classes.ktruss(c, 8)) == rows(structure.ktruss(g, 8))


def test_common_groups_over_classes(both, monkeypatch):
    """Numbers of common groups, and distances by them, from classes: also when a class is cut into parts."""
    of, g = both
    c = classes.alike(of)
    assert c.pairs.count() < g.edges.count() and c.sizes.where("w > 1").count() > 0
    for part in (2, 256):
        monkeypatch.setattr(classes, "PART", part)
        assert rows(classes.edges(of)) == rows(g.edges.select("src", "dst", "ew"))
    for source in (0, 50, 52):  # 50 and 51 are of one class
        assert rows(classes.paths(of, source)) == rows(traversal.sssp(g, source).select("id", "dist"))


def test_queries_over_classes_equal_those_over_edges(spark):
    of, g = graphs.shared_lines(spark, SF), graphs.doc_line(spark, SF).held()
    assert rows(classes.edges(of)) == rows(g.edges.select("src", "dst", "ew"))
    assert rows(classes.paths(of, of.agg(F.min("id")).first()[0])) == rows(traversal.sssp(g, of.agg(F.min("id")).first()[0]).select("id", "dist"))


def test_sums_over_classes(both):
    of, g = both
    c = classes.twins(of)
    near = lambda df: {r[0]: pytest.approx(tuple(r[1:]), abs=1e-9) for r in df.collect()}
    plain = lambda df: {r[0]: tuple(r[1:]) for r in df.collect()}
    assert plain(classes.pagerank(c, 3)) == near(ranking.pagerank(g, iters=3))
    assert plain(classes.hits(c, 3)) == near(ranking.hits(g, iters=3).select("id", "hub", "authority"))
    labels = g.nodes.select("id", (F.col("id") * 7 % 5).alias("label"))
    assert rows(classes.majority_labels(c, labels, 3)) == rows(structure.majority_labels(g, labels, 3).select("id", "label"))


def test_counter_reads_its_values(spark):
    for values in ([3.0, 7.0, 2.0], [1.0]):
        got = recursion.sql99_counter_of(spark, spark.createDataFrame([(v,) for v in values], "v double"))
        assert sorted(r.n for r in got.collect()) == list(range(1, int(max(values)) + 1))
    assert recursion.sql99_counter_of(spark, spark.createDataFrame([], "v double")).count() == 0


def test_lines_are_read_once(spark, monkeypatch):
    """Lines go on as digests: the first table written has them, and none has a text."""
    written, plain = [], graphs.cut
    monkeypatch.setattr(graphs, "cut", lambda df: written.append(dict(df.dtypes)) or plain(df))
    of = graphs.shared_lines(spark, SF)
    assert written[0] == {"doc_id": "bigint", "line": "binary"} and not any("string" in kinds.values() for kinds in written)
    each = {}
    for doc, text in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect():
        for line in (text or "").split("\n"):
            if len(line.strip(" ")) >= 40:
                each.setdefault(line.strip(" "), set()).add(doc)
    want = sorted(tuple(sorted(docs)) for docs in each.values() if len(docs) > 1)
    assert sorted(tuple(sorted(r.ids)) for r in of.groupBy("grp").agg(F.collect_list("id").alias("ids")).collect()) == want


@pytest.mark.parametrize("order", ["min", "max"])
def test_runs_side_by_side(spark, both, monkeypatch, order):
    """All runs take the rounds of the longest one, and give what each gives alone."""
    of, g = both
    rounds, plain = [], groups.cut_with
    monkeypatch.setattr(groups, "cut_with", lambda *a, **b: rounds.append(1) or plain(*a, **b))
    got = groups.independent_runs(of, 4, 7, order).collect()
    assert len(rounds) == max(r.rounds for r in got)
    assert {tuple(r) for r in got} == rows(structure.independent_runs(g, 4, 7, order))
    assert rows(groups.independent_runs(of.where("false"), 2)) == {(42, 0, 0), (43, 0, 0)}


def preferred(weight):
    """Rounds of mutual preferences in plain Python; ``weight`` has an edge's ends in order."""
    left, out, r = dict(weight), set(), 0
    while left:
        r, best = r + 1, {}
        for e in sorted(left, key=lambda e: (-left[e], e)):
            for x in e:
                best.setdefault(x, e)
        made = [e for e in left if best[e[0]] == best[e[1]] == e]
        out |= {(*e, r) for e in made}
        gone = {x for e in made for x in e}
        left = {e: w for e, w in left.items() if not gone & set(e)}
    return out


def test_matching_over_classes(spark, both):
    """Pairs and rounds are those on edges; a class of copies takes one pass, not a round for every two."""
    of, g = both
    assert rows(classes.matching(of)) == rows(structure.node_matching(g, by="edge"))
    assert classes.matching(of.where("false")).count() == 0
    copies = spark.range(600).select("id", F.lit(1).cast("long").alias("grp"))
    assert rows(classes.matching(copies)) == {(i, i + 1, i // 2 + 1) for i in range(0, 600, 2)}


@pytest.mark.parametrize("seed", range(40))
def test_pairs_of_classes_in_order(seed):
    rng = random.Random(seed)
    ids = rng.sample(range(500), 60)
    sets = [rng.sample(ids[: rng.choice([20, 60])], rng.choice([2, 3, 6, 12])) for _ in range(rng.choice([4, 9, 20]))]
    sets += [ids[20:34], ids[20:34], ids[18:40], ids[18:26] + ids[50:54], ids[30:60], ids[40:60]][: rng.randrange(7)]
    lines, weight = {}, {}
    for k, some in enumerate(sets):
        for i in some:
            lines.setdefault(i, set()).add(k)
    for a in lines:
        for b in lines:
            if a < b and lines[a] & lines[b]:
                weight[a, b] = len(lines[a] & lines[b])
    name = {i: min(j for j in lines if lines[j] == lines[i]) for i in lines}
    pairs = {(w, name[a], name[b]) if name[a] <= name[b] else (w, name[b], name[a]) for (a, b), w in weight.items()}
    stream = [(None, name[i], i) for i in lines] + sorted(pairs, key=lambda x: -x[0])
    size = rng.choice([3, 50, 10_000])
    batches = [pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*stream[at : at + size], strict=True)], ["level", "a", "b"]) for at in range(0, len(stream), size)]
    got = [tuple(r.values()) for b in classes._matched(iter(batches)) for r in b.to_pylist()]
    assert len(got) == len(set(got)) and set(got) == preferred(weight)


@pytest.mark.parametrize("wide", [1, 3, 64])
def test_wide_groups_meet_over_bundles(both, monkeypatch, wide):
    """Sums over neighbours never make the pairs of classes, and none is counted twice where wide and other groups overlap."""
    monkeypatch.setattr(classes, "WIDE", wide)
    of, g = both
    c = classes.twins(of)
    near = lambda df: {r[0]: pytest.approx(tuple(r[1:]), abs=1e-9) for r in df.collect()}
    plain = lambda df: {r[0]: tuple(r[1:]) for r in df.collect()}
    assert rows(classes.degree_distribution(c)) == rows(structure.degree_distribution(g.edges))
    assert plain(classes.pagerank(c, 2)) == near(ranking.pagerank(g, iters=2))
    assert plain(classes.hits(c, 2)) == near(ranking.hits(g, iters=2).select("id", "hub", "authority"))
    labels = g.nodes.select("id", (F.col("id") * 7 % 5).alias("label"))
    assert rows(classes.majority_labels(c, labels, 3)) == rows(structure.majority_labels(g, labels, 3).select("id", "label"))
    assert "pairs" not in vars(c)
    assert (c.bundles.of.count() > 0) == (wide < 64)


def test_wide_groups_grow_with_their_members(spark):
    """Classes of one wide group: as many rows as classes, where the pairs grow with the square."""
    of = spark.range(400).select("id", F.lit(1).cast("long").alias("grp")).unionByName(spark.range(400).select("id", (F.col("id") + 2).alias("grp")))
    of = of.unionByName(spark.range(400).select((F.col("id") + 1000).alias("id"), (F.col("id") + 2).alias("grp")))
    c = classes.twins(of)
    assert c.bundles.near.count() == 1 and c.bundles.rest.count() < 5 * 400
    assert rows(classes.degree_distribution(c)) == {(400, 400), (1, 400)}


@pytest.mark.parametrize("wide, part", [(1, 2), (3, 256)])
def test_pairs_over_bundles(both, monkeypatch, wide, part):
    """Pairs come once from bundles or from classes, with all their common groups, also where a pair has wide and other groups in common."""
    monkeypatch.setattr(classes, "WIDE", wide)
    monkeypatch.setattr(classes, "PART", part)
    monkeypatch.setattr(classes, "DEALT", 50)
    of, g = both
    each = lambda df: sorted(tuple(r) for r in df.collect())
    assert each(classes.edges(of)) == each(g.edges.select("src", "dst", "ew"))
    c = classes.twins(of)
    assert each(classes.kcore_pairs(c, 8)) == each(structure.kcore(g, 8))
    c = classes.alike(of)
    assert each(c.spread(c.members).select("src", "dst")) == each(g.edges.select("src", "dst"))
    a, b = c.sets.select("grp", F.col("class").alias("src")), c.sets.select("grp", F.col("class").alias("dst"))
    met = a.join(b, "grp").groupBy("src", "dst").agg(F.count("*").alias("ew")).join(c.sizes, F.col("src") == F.col("class")).where("src <> dst or w > 1")
    assert each(c.pairs) == each(met.select("src", "dst", "ew"))


def test_a_wide_group_makes_no_pairs_of_classes(spark, monkeypatch):
    """400 classes in one group and 400 groups of two: what is written before the pairs of nodes grows with the classes."""
    of = spark.range(400).select("id", F.lit(1).cast("long").alias("grp")).unionByName(spark.range(400).select("id", (F.col("id") + 2).alias("grp")))
    of = of.unionByName(spark.range(400).select((F.col("id") + 1000).alias("id"), (F.col("id") + 2).alias("grp")))
    seen, write = [], classes.cut
    monkeypatch.setattr(classes, "cut", lambda df: seen.append(out := write(df)) or out)
    made = classes.edges(of)
    assert max(df.count() for df in seen) <= 1600
    assert made.count() == 400 * 399 + 800


def test_pairs_of_a_core_are_dealt_over_tasks(spark, monkeypatch):
    """400 nodes in one group, each with a group of its own: their pairs are made by several tasks, and each once."""
    of = spark.range(400).select("id", F.lit(1).cast("long").alias("grp")).unionByName(spark.range(400).select("id", (F.col("id") + 2).alias("grp")))
    monkeypatch.setattr(classes, "PART", 32)
    monkeypatch.setattr(classes, "DEALT", 20_000, raising=False)
    made = classes.kcore_pairs(classes.alike(of), 5).select("src", "dst", F.spark_partition_id().alias("task"))
    assert made.select("task").distinct().count() >= 4
    assert made.select("src", "dst").distinct().count() == made.count() == 400 * 399


@pytest.mark.parametrize("wide, k", [(3, 4), (1, 5), (64, 4)])
def test_trusses_count_open_pairs_alone(both, monkeypatch, wide, k):
    """The truss of a graph on edges, with and without wide groups; triangles of classes are not listed."""
    of, g = both
    monkeypatch.setattr(classes, "WIDE", wide, raising=False)
    monkeypatch.setattr(classes, "_closed", None)
    made = classes.ktruss(classes.twins(of), k).collect()
    assert len(made) == len(set(made)) and {tuple(r) for r in made} == rows(structure.ktruss(g, k))
