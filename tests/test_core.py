import math
import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from relgraph import measures
from relgraph.algos import components, ranking, structure, traversal
from relgraph.algos.walks import walk
from relgraph.baselines import recursion
from relgraph.functions import semiring as S
from relgraph.model import Graph, GraphError
from relgraph.operators import algebra, products
from relgraph.operators.antijoin import STRATEGIES, anti_join
from relgraph.operators.upsert import AmbiguousUpdateError, union_by_update
from relgraph.plans import layout
from relgraph.plans.capabilities import chain, probe
from relgraph.plans.loop import Append, AppendDistinct, Fold, Policy, Stats, TimedOut, run
from relgraph.plans.programs import PROGRAMS, UNSAFE, rows_read
from relgraph.plans.query import IllegalCombineError, MutualQuery, QueryError, RecursiveQuery, SchemaMismatchError, is_monotone, references
from relgraph.plans.rules import Literal, Rule, bistate, is_stratified, is_xy_stratified, judge, operator_counts, operator_rules
from relgraph.plans.sqltext import graph_sql, parse
from relgraph.plans.storage import Generations, cut
from relgraph.sources import graphs, io
from relgraph.streaming import edges as stream
from tests.conftest import SF, SF2


def arcs(spark, rows, kind="long"):
    return spark.createDataFrame([(a, b, w) for a, b, w in rows], f"src long, dst long, ew {kind}")


def graph(spark, rows, kind="long", directed=True):
    return Graph.of(arcs(spark, rows, kind), directed)


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize("name", list(S.SEMIRINGS))
def test_semiring_laws(name):
    samples = [0, 1, 2, 3, 7] if name in ("or_and", "plus_times", "max_times") else [1, 2, 3, 7]
    S.check_semiring(S.SEMIRINGS[name], samples)


def test_broken_semiring_is_found():
    bad = S.Semiring("bad", F.sum, lambda a, b: a - b, 0, 0, lambda x, y: x + y, lambda x, y: x - y)
    with pytest.raises(ValueError):
        S.check_semiring(bad, [1, 2, 3])


@pytest.mark.parametrize("name", ["plus_times", "min_plus", "max_times", "min_times", "max_min"])
def test_products_against_numpy_and_algebra(spark, name):
    rng, ring = random.Random(3), S.SEMIRINGS[name]
    a = arcs(spark, [(i, j, rng.randint(1, 9)) for i in range(8) for j in range(8) if rng.random() < 0.4])
    v = spark.createDataFrame([(i, rng.randint(1, 9)) for i in range(8) if i % 3], "id long, vw long")
    assert rows(products.matmat(a, a, ring)) == rows(algebra.matmat_by_algebra(a, a, ring))
    assert rows(products.matvec(a, v, ring)) == rows(algebra.matvec_by_algebra(a, v, ring))
    assert rows(products.matvec(products.transpose(a), v, ring)) == rows(products.matvec(a, v, ring, on="src"))
    if name == "plus_times":
        m = np.zeros((8, 8), int)
        for s, d, w in rows(a):
            m[s, d] = w
        assert {(s, d): w for s, d, w in rows(products.matmat(a, a))} == {(i, j): (m @ m)[i, j] for i in range(8) for j in range(8) if (m @ m)[i, j]}


def test_union_by_update_strategies(spark):
    r = spark.createDataFrame([(1, 10.0), (2, 20.0), (3, None)], "k long, v double")
    s = spark.createDataFrame([(2, None), (3, 33.0), (4, 44.0)], "k long, v double")
    want = {(1, 10.0), (2, None), (3, 33.0), (4, 44.0)}
    for how in ("outer_join", "merge", "update_from", "anti_union", "tagged_agg"):
        assert rows(union_by_update(r, s, ["k"], how)) == want, how
    assert rows(algebra.union_by_update_by_algebra(r, s, "k")) == want
    assert rows(union_by_update(r, s, None)) == rows(s)
    twice = s.union(spark.createDataFrame([(4, 1.0)], s.schema))
    for how in ("merge", "outer_join"):
        with pytest.raises(AmbiguousUpdateError):
            union_by_update(r, twice, ["k"], how)
    assert (4, 1.0) in rows(union_by_update(r, twice, ["k"], "update_from"))
    many = r.union(spark.createDataFrame([(2, 21.0)], r.schema))  # several old rows for one new one are allowed
    assert Counter(x.v for x in union_by_update(many, s, ["k"]).collect() if x.k == 2) == {None: 2}


def test_anti_join_strategies(spark):
    r, s = spark.createDataFrame([(i,) for i in range(6)], "a long"), spark.createDataFrame([(1,), (3,), (3,)], "a long")
    for how in STRATEGIES:
        assert rows(anti_join(r, s, "a", how)) == {(0,), (2,), (4,), (5,)}
    assert rows(algebra.anti_join_by_algebra(r, s, "a")) == {(0,), (2,), (4,), (5,)}
    null = s.union(spark.createDataFrame([(None,)], "a long"))
    assert rows(anti_join(r, null, "a", "not_in")) == set() and len(rows(anti_join(r, null, "a", "not_exists"))) == 4
    with pytest.raises(ValueError):
        anti_join(r, s, "a", "not_in", not_in_rows=1)
    plan = anti_join(r, s, "a")._jdf.queryExecution().executedPlan().toString()
    assert "LeftAnti" in plan and "CartesianProduct" not in plan


@pytest.mark.parametrize("block, width", [(2, 3), (2048, 4096)])
def test_products_of_blocks(spark, monkeypatch, block, width):
    """Blocks give what the join gives: signs that cancel, values above 2**53, keys and rows that are null, empty sides."""
    monkeypatch.setattr(products, "BLOCK", block)
    monkeypatch.setattr(products, "WIDTH", width)
    a = [(i, k, (i * 7 + k * 3) % 11 - 5) for i in range(9) for k in range(8) if (i + k) % 3] + [(None, 2, 4), (3, None, 9), (20, 99, 1)]
    b = [(k % 5, i, (1 << 40) + k * i) for k in range(8) for i in range(6)]
    e, f = (spark.createDataFrame(x, "src long, dst long, ew long") for x in (a, b))
    for x, y, on in ((e, e, ("dst", "dst")), (e, e, ("src", "src")), (e, f.groupBy("src", "dst").agg(F.max("ew").alias("ew")), ("dst", "src"))):
        assert rows(products.matmat_blocks(x, y, *on)) == rows(products.matmat(x, y, S.PLUS_TIMES, *on))
    big = spark.createDataFrame([(1, 1, 1 << 30), (1, 2, 3), (2, 1, (1 << 30) + 1), (2, 2, 1)], "src long, dst long, ew long")
    assert rows(products.matmat_blocks(big, big, "dst", "dst")) == rows(products.matmat(big, big, S.PLUS_TIMES, "dst", "dst"))
    assert products.matmat_blocks(e.where("false"), e, "dst", "dst").count() == 0


def test_not_in_of_any_size(spark, monkeypatch):
    monkeypatch.setattr("relgraph.operators.antijoin.NOT_IN_ROWS", 1)
    r = spark.createDataFrame([(1,), (2,), (2,), (None,)], "a long")
    for inner, want in (([1, 3], [2, 2]), ([1, 3, None], []), ([4, 5], [1, 2, 2]), ([None, None], []), ([], [1, 2, 2, None])):
        s = spark.createDataFrame([(x,) for x in inner], "b long")
        got = anti_join(r, s, ("a", "b"), "not_in")
        assert got.columns == ["a"] and sorted((x.a for x in got.collect()), key=str) == sorted(want, key=str), inner
    chain = graph(spark, [(i, i + 1, 1) for i in range(4)])
    assert rows(structure.toposort(chain, "not_in")) == {(i, i) for i in range(5)}


def test_overwriting_loses_what_folding_keeps(spark):
    two = graph(spark, [(1, 2, 1), (2, 1, 1)])
    assert rows(traversal.weak_components(two, literal_rounds=1)) == {(1, 2), (2, 1)}
    assert rows(traversal.weak_components(two, literal_rounds=2)) == {(1, 1), (2, 2)}
    assert rows(traversal.weak_components(two)) == {(1, 1), (2, 1)}
    three = graph(spark, [(1, 2, 1), (2, 3, 1), (3, 1, 1)])
    assert rows(traversal.sssp(three, 1)) == {(1, 0), (2, 1), (3, 2)}
    detour = graph(spark, [(1, 2, 1), (1, 3, 1), (3, 4, 1), (4, 2, 9)])
    assert (1, 2, 1) in rows(traversal.apsp(detour)) and (1, 2, 1) not in rows(traversal.apsp(detour, literal=True))
    with pytest.raises(traversal.NegativeCycleError):
        traversal.sssp(graph(spark, [(1, 2, -1), (2, 1, 0)]), 1)


def test_pagerank_modes(spark):
    g = graph(spark, [(1, 2, 1), (1, 3, 1), (2, 3, 1), (3, 2, 1)])
    keep = dict(rows(ranking.pagerank(g, sources="keep", init=0.0)))
    assert keep[1] == 0 and math.isclose(keep[2], 0.304215, abs_tol=1e-6)
    full = dict(rows(ranking.pagerank(g, iters=80, chain=10)))
    assert all(math.isclose(full[i], x, abs_tol=1e-5) for i, x in ((1, 0.05), (2, 0.475), (3, 0.475)))
    assert set(dict(rows(ranking.pagerank(g, sources="drop", init=0.0)))) == {2, 3}
    same = dict(rows(ranking.restart_rank(g, g.nodes.select("id", F.lit(1 / 3).alias("vw")), iters=80, chain=10)))
    assert all(math.isclose(full[i], same[i], abs_tol=1e-9) for i in full)
    lost = graph(spark, [(1, 2, 1)])
    assert math.isclose(sum(dict(rows(ranking.pagerank(lost, dangling="uniform"))).values()), 1, abs_tol=1e-9)


def test_hits_and_simrank(spark):
    g = graph(spark, [(1, 2, 1), (1, 3, 1), (2, 3, 1)])
    got = rows(ranking.hits(g))
    assert math.isclose(sum(h * h for _, h, _ in got), 1) and math.isclose(sum(a * a for _, _, a in got), 1)
    back = {(i, h, a) for i, h, a in rows(ranking.hits(graph(spark, [(2, 1, 1), (3, 1, 1), (3, 2, 1)]), orientation="printed"))}
    assert {i: round(h, 9) for i, h, _ in back} == {i: round(h, 9) for i, h, _ in got}
    sim = {(a, b): s for a, b, s in rows(ranking.simrank(graph(spark, [(1, 2, 1), (1, 3, 1)]), iters=2))}
    assert math.isclose(sim[2, 3], 0.8) and sim[2, 2] == 1 and math.isclose(sim[3, 2], sim[2, 3])


def test_order_and_cycles(spark):
    g = graph(spark, [(1, 2, 1), (2, 3, 1), (1, 3, 1)])
    for fast in (False, True):
        assert rows(structure.toposort(g, fast=fast)) == {(1, 0), (2, 1), (3, 2)}
    loop = graph(spark, [(1, 2, 1), (2, 3, 1), (3, 2, 1)])
    with pytest.raises(structure.CycleError):
        structure.toposort(loop)
    assert rows(structure.toposort(loop, on_cycle="report")) == {(1, 0)}


def test_sets_and_cores_are_valid(spark):
    g = graphs.doc_line(spark, SF)
    e = {(a, b) for a, b, _ in rows(g.edges)}
    near = defaultdict(set)
    for a, b in e:
        near[a].add(b)
    chosen = {i for i, _ in rows(structure.independent_set(g))}
    assert not any(b in chosen for a in chosen for b in near[a]) and all(i in chosen or near[i] & chosen for i in near)
    pairs = rows(structure.node_matching(g))
    ends = [x for a, b, _ in pairs for x in (a, b)]
    assert len(ends) == len(set(ends)) and all((a, b) in e for a, b, _ in pairs) and not any(a not in ends and b not in ends for a, b in e)
    heavy = rows(structure.node_matching(g, by="edge"))
    used = [x for a, b, _ in heavy for x in (a, b)]
    assert len(used) == len(set(used)) and not any(a not in used and b not in used for a, b in e)
    for strict in (True, False):
        core = rows(structure.kcore(g, 3, strict))
        degree = Counter(a for a, _ in core)
        assert all(n > 3 if strict else n >= 3 for n in degree.values())
    numbers = dict(rows(structure.core_numbers(g)))
    assert {i for i, c in numbers.items() if c >= 3} == {a for a, _ in rows(structure.kcore(g, 3, False))}
    truss = rows(structure.ktruss(g, 4))
    both = {(a, b) for a, b in truss} | {(b, a) for a, b in truss}
    assert all(sum((a, x) in both and (b, x) in both for x in near) >= 2 for a, b in truss)


def test_components_both_ways(spark):
    g = graphs.doc_line(spark, SF)
    small = rows(components.star_components(g.edges, "src", "dst"))
    was, components.SMALL = components.SMALL, 0
    try:
        assert rows(components.star_components(g.edges, "src", "dst")) == small == rows(traversal.weak_components(g))
        chain = graph(spark, [(i, i + 1, 1) for i in range(200)])
        assert {c for _, c in rows(components.star_components(chain.edges, "src", "dst"))} == {0}
    finally:
        components.SMALL = was
    assert components.star_components(g.edges.limit(0), "src", "dst").count() == 0


def test_paths_and_bisimulation(spark):
    g = graph(spark, [(1, 2, 1), (2, 3, 5), (1, 3, 9), (3, 4, 1)])
    dist = traversal.sssp(g, 1, parents=True)
    assert {(r.id, r.dist) for r in dist.collect()} == {(1, 0), (2, 1), (3, 6), (4, 7)} and traversal.path_of(dist, 4) == [1, 2, 3, 4]
    assert traversal.closure(graph(spark, [(1, 2, 1), (2, 3, 1), (3, 4, 1)])).count() == 6
    assert rows(traversal.diameter(graph(spark, [(1, 2, 1), (2, 3, 1)]))) == {(2, 2, 6)}
    assert rows(traversal.diameter(graph(spark, [(1, 2, 1), (2, 3, 1)]), sketch=True)) == {(2, 2, 6)}
    tree = graph(spark, [(1, 2, 1), (1, 3, 1), (2, 4, 1), (3, 5, 1)])
    blocks = dict(rows(structure.bisimulation(tree, tree.nodes.select("id", F.lit("x").alias("label")))))
    assert blocks[2] == blocks[3] and blocks[4] == blocks[5] and blocks[1] != blocks[2] != blocks[4]
    two = graph(spark, [(a, b, 1) for group in ((1, 2, 3), (4, 5, 6)) for a in group for b in group if a != b] + [(3, 4, 1), (4, 3, 1)], directed=False)
    assert len(set(dict(rows(structure.markov_cluster(two))).values())) == 2


def test_loop_rules(spark):
    one = spark.createDataFrame([(0,)], "n long")
    step = lambda r, d, k: r.select((F.col("n") + 1).alias("n"))
    with pytest.raises(ValueError):
        run(one, step, Append())
    with pytest.raises(ValueError):
        Policy(max_iterations=40_000)
    assert run(one, step, Append(), Policy(max_iterations=0)).df.count() == 1
    got = run(one, lambda r, d, k: d.select((F.col("n") + 1).alias("n")), Append(), Policy(max_iterations=3))
    assert rows(got.df) == {(0,), (1,), (2,), (3,)} and got.stats.status == "capped" and got.stats.rows == [1, 2, 3, 4]
    done = run(one, lambda r, d, k: r.select(F.least(F.col("n") + 1, F.lit(2)).cast("long").alias("n")), AppendDistinct())
    assert rows(done.df) == {(0,), (1,), (2,)} and done.stats.status == "done"
    v = spark.createDataFrame([(1, 5)], "id long, vw long")
    assert rows(run(v, lambda r, d, k: r.withColumn("vw", F.col("vw") - 1), Fold(("id",), S.MAX_TIMES), Policy(stop="unchanged")).df) == {(1, 5)}


def test_safety(spark):
    local = [Rule("p", (Literal("p", True, True),))]
    assert not is_xy_stratified(local).ok
    assert not is_stratified([Rule("p", (Literal("q", True),)), Rule("q", (Literal("p"),))])
    assert is_stratified([Rule("p", (Literal("q", True),)), Rule("q", (Literal("e"),))])
    rank = [Rule("sent", (Literal("rank", True),)), Rule("rank", (Literal("sent", False, True), Literal("rank")))]
    assert not is_stratified(rank) and is_xy_stratified(rank).ok
    assert {x.pred for r in bistate(rank) for x in r.body} == {"rank@old", "sent@new"}
    assert is_xy_stratified([Rule("p", (Literal("p"),)), Rule("q", (Literal("q"),))]).cycles == 2
    assert sorted(references(spark, "select x from a where not exists (select 1 from b where b.y = a.x)")) == [("a", False), ("b", True)]
    assert is_monotone(spark, "select a.x from r join a on r.x = a.x", "r") and not is_monotone(spark, "select max(x) from r", "r")


def test_query_validation(spark):
    arcs(spark, [(1, 2, 1), (2, 3, 1)]).createOrReplaceTempView("t_arcs")

    def q(**k):
        return RecursiveQuery(spark, "t_r", ["src", "dst"], ["select src, dst from t_arcs"], ["select r.src, a.dst from t_r r join t_arcs a on r.dst = a.src"], **k)

    assert rows(q().run().df) == {(1, 2), (2, 3), (1, 3)} and q().classify() == "linear"
    with pytest.raises(IllegalCombineError):
        q().step("select * from t_r").upsert_on("src").validate()
    with pytest.raises(QueryError):
        q().let("x", "select * from y").let("y", "select * from t_arcs").validate()
    with pytest.raises(QueryError):
        q().let("x", "select * from x").validate()
    with pytest.raises(QueryError):
        q().append(distinct=False).validate()
    with pytest.raises(SchemaMismatchError):
        q().upsert_on("nothing").validate()
    with pytest.raises(QueryError):
        RecursiveQuery(spark, "t_r", ["a"], ["select a from t_r"], ["select a from t_r"]).validate()
    with pytest.raises(SchemaMismatchError):
        RecursiveQuery(spark, "t_r", ["a"], ["select src, dst from t_arcs"], ["select * from t_r"]).run()


def test_text_form(spark):
    arcs(spark, [(1, 2, 1), (2, 3, 1), (3, 4, 1)]).createOrReplaceTempView("t_arcs")
    text = "ITERATE t_c(a, b) FROM (select src, dst from t_arcs) STEP (select x.a, y.b from t_c x join t_c y on x.b = y.a) APPEND DISTINCT SELECT count(*) as n, ')' as p FROM t_c"
    assert parse(spark, text).classify() == "nonlinear" and rows(graph_sql(spark, text)) == {(6, ")")}
    assert rows(graph_sql(spark, "ITERATE t_n(n) FROM (select 0) STEP (select n + 1 from t_n) REPLACE LIMIT 4 STEPS")) == {(4,)}
    for bad in ("ITERATE t(a) FROM (select 1 STEP (select 1) APPEND", "ITERATE t(a) STEP (select 1) APPEND", "FOO"):
        with pytest.raises(QueryError):
            parse(spark, bad)
    assert len(rows(recursion.sql99_closure(spark, arcs(spark, [(1, 2, 1), (2, 3, 1), (3, 4, 1)])))) == 6


def test_windowed_rows_grow(spark):
    g = graph(spark, [(a, b, 1) for a in range(4) for b in range(4)])
    linear = dict(rows(recursion.rows_per_level(recursion.windowed_pagerank(g, 3))))
    wild = dict(rows(recursion.rows_per_level(recursion.windowed_pagerank(g, 3, distinct=False))))
    assert linear == {0: 4, 1: 4, 2: 4, 3: 4} and wild == {0: 4, 1: 16, 2: 64, 3: 256}
    level = {r.id: r.rank for r in recursion.windowed_pagerank(g, 15).where("level = 15").collect()}
    ours = dict(rows(ranking.pagerank(g, init=0.0)))
    assert all(math.isclose(level[i], ours[i]) for i in ours)
    over = {round(r.rank, 9) for r in recursion.windowed_pagerank(g, 2, distinct=False).where("level = 2").collect()}
    assert over != {round(x, 9) for x in dict(rows(ranking.pagerank(g, init=0.0, iters=2))).values()}
    chain = graph(spark, [(1, 2, 3), (2, 3, 4), (1, 3, 9)])
    assert rows(recursion.windowed_sssp(chain, 1, 3)) == {(1, 0), (2, 3), (3, 7)}


def test_layout_and_plans(spark):
    g = graphs.key_transition(spark, SF)
    v = g.nodes.select("id", F.lit(1).alias("vw"))
    assert rows(layout.salted_matvec(g.edges, v)) == rows(products.matvec(g.edges, v, on="src"))
    e, p = layout.pin(g.edges, "src", 4), layout.pin(v, "id", 4)
    try:
        was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        spark.conf.set("spark.sql.shuffle.partitions", "4")
        met = products.matvec(e, p, on="src")
        assert layout.exchanges(met) == 1 and rows(met) == rows(products.matvec(g.edges, v, on="src"))
        assert layout.plan_operators(met)["CartesianProduct"] == 0
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
        spark.conf.set("spark.sql.shuffle.partitions", "8")
        layout.unpin(e, p)


def test_streams(spark):
    events = stream.edge_stream(spark, f"{SF}/event[s].parquet", f"{SF}/events.parquet")
    assert stream.replay(stream.deduped(events), "append").count() == spark.read.parquet(f"{SF}/events.parquet").count()
    state = stream.KeyedState(spark.createDataFrame([(1, 1.0)], "id long, vw double"), ["id"])
    batch = spark.createDataFrame([(1, 2.0), (2, 3.0)], "id long, vw double")
    state(batch, 0)
    state(spark.createDataFrame([(1, 9.0)], "id long, vw double"), 0)  # delivered again
    assert rows(state.df) == {(1, 2.0), (2, 3.0)}
    g = graphs.part_supplier(spark, SF)
    part = g.edges.where("(src + dst) % 5 <> 0")
    dist = traversal.sssp(Graph(g.nodes, part, False), 0)
    assert rows(stream.incremental_sssp(part, dist, g.edges.where("(src + dst) % 5 = 0"))) == rows(traversal.sssp(g, 0))


def test_sources_and_model(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# c\n1 2\n1 2 0.5\n2 3 4\n")
    assert rows(io.read_edge_list(spark, str(tmp_path / "e.txt"))) == {(1, 2, 1.5), (2, 3, 4.0)}
    with pytest.raises(GraphError):
        graph(spark, [(1, 2, 1), (1, 2, 3)]).validate()
    assert graphs.nation_flow(spark, SF2).validate().edges.count() == 625
    with pytest.raises(NotImplementedError):
        products.inverse(arcs(spark, [(1, 2, 1)]))


def test_loops_run_to_the_end(spark):
    chain = graph(spark, [(i, i + 1, 1) for i in range(80)])
    assert rows(traversal.diameter(chain)) == {(80, 55, 3321)}
    short = graph(spark, [(i, i + 1, 1) for i in range(12)])
    ((far, _, pairs),) = rows(traversal.diameter(short, sketch=True))
    assert far == 12 and pairs == 91
    blocks = rows(structure.bisimulation(short, short.nodes.select("id", F.lit(0).alias("label"))))
    assert len({b for _, b in blocks}) == 13
    dense = graph(spark, [(a, b, 1) for a in range(16) for b in range(16) if a != b])
    assert len(rows(structure.independent_set(dense, order="max"))) == 1
    weighted = Graph(dense.nodes.select("id", F.col("id").alias("vw")), dense.edges)
    assert len(rows(structure.node_matching(weighted))) == 8


def test_graphs_without_arcs(spark):
    empty = Graph.of(arcs(spark, []), True, spark.createDataFrame([(1, 1.0), (2, 1.0)], "id long, vw double"))
    assert rows(ranking.hits(empty)) == {(1, 0.0, 0.0), (2, 0.0, 0.0)}
    assert {(i, round(x, 9)) for i, x in rows(ranking.pagerank(empty, iters=2))} == {(1, 0.075), (2, 0.075)}
    assert rows(products.normalise(arcs(spark, [(1, 2, 0), (1, 3, 0)]), weighted=True)) == {(1, 2, 0.0), (1, 3, 0.0)}
    assert structure.toposort(empty).count() == structure.independent_set(empty).count() == 2
    assert structure.node_matching(empty).count() == structure.kcore(empty, 1).count() == 0


def test_directed_cores_count_both_kinds_of_arcs(spark):
    g = graph(spark, [(1, 2, 1), (2, 3, 1), (3, 1, 1), (3, 4, 1), (4, 5, 1)])
    assert {(a, b) for a, b in rows(structure.kcore(g, 2, strict=False))} == {(1, 2), (2, 3), (3, 1)}
    assert dict(rows(structure.core_numbers(g))) == {1: 2, 2: 2, 3: 2, 4: 1, 5: 1}


def test_pinned_pagerank_exchanges_partial_sums_alone(spark, monkeypatch):
    g, seen, real = graphs.key_transition(spark, SF).held(), [], ranking.cut_with
    usual = dict(rows(ranking.pagerank(g, iters=10)))
    monkeypatch.setattr(ranking, "BROADCAST_NODES", 0)
    monkeypatch.setattr(ranking, "cut_with", lambda df, **k: (seen.append(layout.exchanges(df)), real(df, **k))[1])
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        got = dict(rows(ranking.pagerank(g, iters=10, chain=5)))
        hubs = rows(ranking.hits(g, iters=3))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    # five rounds a job: an exchange of sums each, and one of the values where a job reads what the one before it wrote
    assert seen[:2] == [5, 6] and all(math.isclose(usual[i], got[i], abs_tol=1e-12) for i in usual)
    assert {(i, round(h, 9), round(a, 9)) for i, h, a in hubs} == {(i, round(h, 9), round(a, 9)) for i, h, a in rows(ranking.hits(g, iters=3))}


def test_generations_are_merged(spark):
    grown = Generations(cut(spark.createDataFrame([(0,)], "n long")))
    for i in range(1, 30):
        grown.add(cut(spark.createDataFrame([(i,)], "n long")))
        assert len(grown.parts) <= Generations.MOST
    assert rows(grown.df) == {(i,) for i in range(30)} and rows(grown.parts[-1]) == {(29,)}
    many = run(spark.createDataFrame([(0,)], "n long"), lambda r, d, k: d.select((F.col("n") + 1).alias("n")), Append(), Policy(max_iterations=20))
    assert sorted(r.n for r in many.df.collect()) == list(range(21))


def test_variants(spark):
    two = graph(spark, [(1, 2, 1), (3, 4, 1), (4, 5, 1)])
    assert dict(rows(traversal.weak_components(two, extreme="max"))) == {1: 2, 2: 2, 3: 5, 4: 5, 5: 5}
    g = graphs.part_supplier(spark, SF)
    full, stats = dict(rows(traversal.sssp(g, 0))), Stats()
    for target in (3, 40):
        assert dict(rows(traversal.sssp(g, 0, target=target, stats=stats)))[target] == full[target]
    with pytest.raises(ValueError):
        traversal.sssp(graph(spark, [(1, 2, -1)]), 1, target=2)
    keys = spark.createDataFrame([(1, 1), (5, 2)], "id long, mask long")
    back = graph(spark, [(3, 1, 1), (3, 4, 1), (4, 5, 1), (2, 5, 1)])
    assert rows(structure.keyword_roots(back, keys, 2, 2)) == {(3, 3)} and rows(structure.keyword_roots_columns(back, keys, 2, 2)) == {(3, 1, 1)}
    assert rows(structure.token_masks(spark.createDataFrame([(1, "The  und"), (2, None), (3, "x")], "id long, text string"), ["the", "und"])) == {(1, 3)}
    runs = structure.independent_runs(graph(spark, [(1, 2, 1), (2, 3, 1)]), 3).collect()
    assert [r.seed for r in runs] == [42, 43, 44] and {r.size for r in runs} <= {1, 2}
    lost = graph(spark, [(1, 2, 2), (1, 3, 1), (2, 1, 1)])
    ranks = dict(rows(ranking.pagerank(lost, iters=60)))
    again, st = dict(rows(ranking.pagerank(lost, iters=60, tolerance=1e-9, start=ranking.pagerank(lost, iters=60)))), Stats()
    assert all(math.isclose(ranks[i], again[i], abs_tol=1e-6) for i in ranks)
    with pytest.raises(TimedOut):
        ranking.hits(lost, stats=Stats(deadline_s=0.0))
    structure.toposort(graph(spark, [(1, 2, 1), (2, 3, 1)]), stats=st)
    assert st.iterations == 3 and st.status == "done"


def test_walks_mark_cycles(spark):
    loop = arcs(spark, [(1, 2, 1), (2, 1, 1), (2, 3, 1), (1, 4, 1)])
    got = {(tuple(r.path), r.is_cycle): r.turn for r in walk(loop, [1], search="depth").collect()}
    assert got == {((1,), False): 0, ((1, 2), False): 1, ((1, 2, 1), True): 2, ((1, 2, 3), False): 3, ((1, 4), False): 4}
    wide = [tuple(r.path) for r in walk(loop, [1], search="breadth").orderBy("turn").collect()]
    assert wide == [(1,), (1, 2), (1, 4), (1, 2, 1), (1, 2, 3)] and walk(loop, [1], depth=1).count() == 3


def test_probes_over_a_chain_of_a_table(spark):
    """Probes read the numbers of a table: of a chain of any length the answers are known, shorter ones tell nothing."""
    for most in (4, 6):
        k = chain(spark.createDataFrame([(n,) for n in range(3, 3 + most)] * 3 + [(None,)], "n int"))
        assert k == most and spark.table("rg_steps").count() == most - 1
        got = {f: probe(spark, f, k) for f in ("linear recursion", "nonlinear recursion", "several recursive queries", "negation")}
        assert got == {"linear recursion": "yes", "nonlinear recursion": "incomplete", "several recursive queries": "yes", "negation": "no"}
    for numbers in ([], [1, 2, 3], [1, 2, 4, 5]):
        with pytest.raises(ValueError):
            chain(spark.createDataFrame([(n,) for n in numbers], "n int"))


def test_rule_bases_of_a_table(spark):
    bases = {1: [("p", "q", False)], 2: [("p", "q", True), ("q", "p", False)], 3: [("p", "p", True)], 4: [("p", "p", False), ("q", "q", False)], 5: [("p", "q", True), ("r", "p", True)]}
    got = judge(spark.createDataFrame([(k, *x) for k, v in bases.items() for x in v], "k long, head string, body string, negative boolean"), "k")
    assert rows(got) == {(1, True, True), (2, True, False), (3, True, False), (4, False, True), (5, True, True)}


def test_rows_of_a_round():
    assert rows_read(PROGRAMS["pagerank"][1], 10, 70) == {"matvec": 80, "ubu": 20}
    assert rows_read(PROGRAMS["simrank"][1], 10, 70)["matmat"] == 2 * (70 + 100)


def test_programs_and_rules():
    for name, (loops, body) in PROGRAMS.items():
        assert is_xy_stratified(operator_rules(body, loops)).ok, name
    for loops, body in UNSAFE.values():
        assert not is_xy_stratified(operator_rules(body, loops)).ok
    assert operator_counts(PROGRAMS["hits"][1])["matvec"] == 2
    assert operator_rules([("anti", "t", "r", "s")], []) == [Rule("t", (Literal("r"), Literal("s", True)))]
    assert operator_rules([("ubu", "r", "r", "s")], ["r"]) == [Rule("r", (Literal("r"), Literal("s"), Literal("s", True)))]
    with pytest.raises(ValueError):
        operator_rules([("matvec", "t", "a")], [])


def test_mutual_and_semi_naive_queries(spark):
    arcs(spark, [(1, 2, 1), (2, 3, 1), (3, 1, 1), (3, 4, 1)]).createOrReplaceTempView("t_arcs")
    q = MutualQuery(spark, ["id"]).relation("t_even", "select 1", "select dst from t_arcs join t_odd on src = id").relation("t_odd", "select 1 where false", "select dst from t_arcs join t_even on src = id")
    assert q.classify() == "mutual" and {(r.part, r.id) for r in q.run().df.collect()} == {(p, i) for p in ("t_even", "t_odd") for i in range(1, 5)}
    with pytest.raises(QueryError):
        MutualQuery(spark, ["id"]).relation("t_even", "select 1", "select max(id) from t_odd").relation("t_odd", "select 2", "select id from t_even").validate()
    r = RecursiveQuery(spark, "t_r", ["src", "dst"], ["select src, dst from t_arcs"], ["select r.src, a.dst from t_r r join t_arcs a on r.dst = a.src"])
    assert r.semi_naive() and r.run().df.count() == 12
    squares = RecursiveQuery(spark, "t_r", ["src", "dst"], ["select src, dst from t_arcs"], ["select x.src, y.dst from t_r x join t_r y on x.dst = y.src"])
    assert not squares.semi_naive() and squares.run().df.count() == 12
    with pytest.raises(QueryError):
        squares.to_recursive_cte()
    text = "ITERATE t_c(a) FROM (select 1 -- one ) and '\n) LET t_n(b) AS (select a /* ) */ + 1 from t_c where a < 4) STEP (select b from t_n) APPEND DISTINCT"
    assert rows(graph_sql(spark, text)) == {(1,), (2,), (3,), (4,)}
    with pytest.raises(QueryError):
        parse(spark, "ITERATE t_c(a) FROM (select 1 /* ) STEP (select 1) APPEND")


def test_measures(spark):
    used = measures.usage(spark, lambda: spark.range(100_000).groupBy((F.col("id") % 7).alias("k")).count().collect())
    assert used.wall_s > 0 and used.stages >= 1 and used.shuffle_bytes > 0 and used.busy(8) >= 0
    assert measures.line_fit([(1, 3), (2, 5), (3, 7)]) == (1.0, 2.0, 1.0) and measures.mean_of_runs(lambda k: k, 3)[0] == 1.0
    a, b = (spark.createDataFrame(list(enumerate(x)), "id long, rank double") for x in ([0.5, 0.3, 0.2], [0.4, 0.4, 0.2]))
    ((l1, largest, shared),) = rows(measures.rank_accuracy(a, b, 2))
    assert math.isclose(l1, 0.2) and math.isclose(largest, 0.1) and shared == 2


def test_sinks_and_layouts(spark, tmp_path):
    e = arcs(spark, [(1, 2, 1.0), (1, 3, 2.0), (2, 3, 4.0)], "double")
    e.write.json(str(tmp_path / "j"))
    assert rows(io.read_edge_json(spark, str(tmp_path / "j"))) == rows(e)
    io.write_edges(e, str(tmp_path / "p"))
    assert rows(spark.read.parquet(str(tmp_path / "p"))) == rows(e)
    io.write_stats(Stats(), str(tmp_path / "s.json"))
    assert "iterations" in (tmp_path / "s.json").read_text()
    assert rows(layout.hubs(e, least=2)) == {(1, 2)}
    spark.sql("drop table if exists t_bucketed")
    assert rows(io.write_bucketed(e, "t_bucketed", "src", 2)) == rows(e)
    spark.sql("drop table t_bucketed")


def test_results_do_not_depend_on_partitions(spark):
    g = graphs.key_transition(spark, SF)
    first = rows(structure.independent_set(g))
    spark.conf.set("spark.sql.shuffle.partitions", "3")
    try:
        assert rows(structure.independent_set(g)) == first
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "8")


def test_entry_and_catalog(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 20
    assert set(entry.oracle_sql()) <= set(entry.queries())
