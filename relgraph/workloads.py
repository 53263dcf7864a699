"""The experiments' workloads: ten algorithms over nine graphs, and strategies over larger graphs.

Settings are the published ones: 15 rounds for ranks, hubs and labels, three keywords to depth 4, k = 5 (80 on the densest graph,
where 10 removes nothing), random labels and node weights from a formula that SQL can follow."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracle as O
from .algos import classes, groups, ranking, structure, traversal
from .model import Graph
from .operators import products
from .registry import add
from .sources import graphs

UNDIRECTED = ("doc_line", "part_supplier", "copart")
DIRECTED = ("key_transition", "page_link", "nation_flow", "turn_chain", "order_chain", "user_key")
LABELS, SEED, DEPTH = 20, 7, 4
_LABEL = f"(id * 2654435761 + {SEED}) % 2147483647 % {LABELS}"
_WEIGHT = f"(id * 2654435761 + 40503 + {SEED}) % 2147483647 % 1000 + 1"
#: Rounds that the unrolled SQL has for each graph, at least as many as its loops need at scale factor 0.01.
PATH_ROUNDS = {"doc_line": 14, "part_supplier": 10, "copart": 12, "key_transition": 12, "page_link": 8, "nation_flow": 8, "turn_chain": 10, "order_chain": 27, "user_key": 8}
MATCH_ROUNDS = {"page_link": 60, "nation_flow": 14, "turn_chain": 8, "order_chain": 12}
EDGE_ROUNDS = {"doc_line": 38, "part_supplier": 20, "copart": 40, "key_transition": 16, "user_key": 16}
CORE_ROUNDS = {"doc_line": 14, "part_supplier": 6, "copart": 10, "key_transition": 4, "page_link": 10, "nation_flow": 3, "turn_chain": 6, "order_chain": 14, "user_key": 4}
#: On dense graphs all nodes prefer the same heaviest neighbour and a round of matching by node weights makes a pair or two, so that
#: it takes 40 to 130 rounds; there edges are weighed instead.
BY_EDGE = tuple(EDGE_ROUNDS)


def core_k(name: str) -> int:
    return 80 if name == "copart" else 5


def labelled(g: Graph) -> DataFrame:
    """(id, label): random labels."""
    return products.attach_labels(g.nodes.select("id"), SEED, LABELS)


def weighted(g: Graph) -> Graph:
    """Random node weights."""
    return Graph(products.attach_weights(g.nodes.select("id"), SEED), g.edges, g.directed)


def keyword_masks(g: Graph) -> DataFrame:
    """Three labels are the keywords."""
    return labelled(g).where("label < 3").select("id", F.pow(F.lit(2.0), F.col("label")).cast("long").alias("mask"))


def first_source(g: Graph) -> int:
    return g.edges.agg(F.min("src")).first()[0]


def _hits(g: Graph, **how) -> DataFrame:
    return ranking.hits(g, **how).select("id", F.round("hub", 6).alias("hub"), F.round("authority", 6).alias("authority"))


RUN = {
    "components": lambda g: traversal.weak_components(g),
    "paths": lambda g: traversal.sssp(g, first_source(g)),
    "pagerank": lambda g: ranking.pagerank(g).select("id", F.round("rank", 9).alias("rank")),
    "hits": _hits,
    "keywords": lambda g: structure.keyword_roots(g, keyword_masks(g), 3, DEPTH),
    "labels": lambda g: structure.majority_labels(g, labelled(g)),
    "independent": lambda g: structure.independent_set(g),
    "matching": lambda g: structure.node_matching(weighted(g)),
    "matching_edges": lambda g: structure.node_matching(g, by="edge"),
    "core": lambda g: structure.kcore(g, 5),
    "toposort": lambda g: structure.toposort(g, on_cycle="report"),
}


def sql(algorithm: str, name: str) -> str:
    """The workload unrolled."""
    directed, paths = name in DIRECTED, PATH_ROUNDS[name]
    return {
        "components": lambda: O.fold(name, "select id, id as vw from n", "{v}.vw", "min", paths, "select id, vw as component from {v}", both=directed),
        "paths": lambda: O.fold(name, "select id, cast(0 as bigint) as vw from n where id = (select min(src) from e)", "{v}.vw + a.ew", "min", paths, "select id, vw as dist from {v}"),
        "pagerank": lambda: O.pagerank(name, out="select id, round(vw, 9) as rank from {v}"),
        "hits": lambda: O.hits(name, False, "zero"),
        "keywords": lambda: O.fold(name, f"select id, cast(pow(2, {_LABEL}) as bigint) as vw from n where {_LABEL} < 3", "{v}.vw", "bit_or", DEPTH, "select id, vw as mask from {v} where vw = 7", back=True),
        "labels": lambda: O.majority(name, f"select id, {_LABEL} as label from n", 15),
        "independent": lambda: O.independent(name, 42, 9),
        "matching": lambda: O.matching(name, _WEIGHT, MATCH_ROUNDS[name]),
        "matching_edges": lambda: O.matching_edges(name, EDGE_ROUNDS[name]),
        "core": lambda: O.core(name, core_k(name), True, CORE_ROUNDS[name], total=directed),
        "toposort": lambda: O.topo(name, paths),
    }[algorithm]()


def _keyword_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    of = graphs.shared_lines(spark, sf_dir)
    nodes = of.select("id").distinct()
    return groups.keyword_roots(of, keyword_masks(Graph(nodes, nodes)), 3, DEPTH)


def _twins(spark: SparkSession, sf_dir: str) -> classes.Classes:
    return classes.twins(graphs.shared_lines(spark, sf_dir))


def _paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    of = graphs.shared_lines(spark, sf_dir)
    return classes.paths(of, of.agg(F.min("id")).first()[0])


#: Cells that need no edges: documents meet over the lines they share.
BY_GROUPS = {
    ("components", "doc_line"): lambda s, d: traversal.weak_components(graphs.line_stars(s, d)),
    ("independent", "doc_line"): lambda s, d: groups.independent_set(graphs.shared_lines(s, d)),
    ("keywords", "doc_line"): _keyword_groups,
    ("core", "doc_line"): lambda s, d: classes.kcore_pairs(_twins(s, d), core_k("doc_line")),
    ("hits", "doc_line"): lambda s, d: classes.hits(_twins(s, d)).select("id", F.round("hub", 6).alias("hub"), F.round("authority", 6).alias("authority")),
    ("labels", "doc_line"): lambda s, d: classes.majority_labels(c := _twins(s, d), labelled(Graph(c.members, c.members))),
    ("matching_edges", "doc_line"): lambda s, d: classes.matching(graphs.shared_lines(s, d)),
    ("paths", "doc_line"): _paths,
    ("pagerank", "doc_line"): lambda s, d: classes.pagerank(_twins(s, d)).select("id", F.round("rank", 9).alias("rank")),
}


def _cell(algorithm: str, name: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        if (algorithm, name) in BY_GROUPS:
            return BY_GROUPS[algorithm, name](spark, sf_dir)
        g = graphs.GRAPHS[name](spark, sf_dir).held()  # derived once
        return structure.kcore(g, core_k(name)) if algorithm == "core" else RUN[algorithm](g)

    return query


def algorithms(name: str) -> list[str]:
    """The grid's algorithms on a graph: ten, and without an order on undirected graphs nine."""
    out = {"toposort": name in DIRECTED, "matching": name not in BY_EDGE, "matching_edges": name in BY_EDGE}
    return [a for a in RUN if out.get(a, True)]


CELLS = [(a, n) for n in UNDIRECTED + DIRECTED for a in algorithms(n)]
for _algorithm, _name in CELLS:
    add(f"exp2_{_algorithm}_{_name}", _cell(_algorithm, _name), sql(_algorithm, _name))

# the strategies of union by update and of the anti-join, on the small and on the large graph of each experiment
for _name, _tag in (("user_key_flow", "exp1"), ("page_link", "exp1a"), ("cust_supplier", "exp1b")):
    for _how in ("outer_join", "merge", "update_from", "tagged_agg", "anti_union", "replace"):
        _mode = "drop" if _how == "replace" else "keep"
        add(
            f"{_tag}_pagerank_{_how}", lambda s, d, n=_name, h=_how, m=_mode: ranking.pagerank(graphs.GRAPHS[n](s, d), sources=m, init=0.0, strategy=h).select("id", F.round("rank", 6).alias("rank")),
            O.pagerank(_name, _mode, "0.0"),
        )
for _how in ("left_anti", "not_exists", "left_outer", "not_in"):
    add(
        f"exp1_toposort_{_how}", lambda s, d, h=_how: structure.toposort(graphs.schema_hierarchy(s, d), h),
        f"{O.start('schema_hierarchy')} select id, (case id % 8 when 0 then 0 when 1 then 1 when 2 then 2 when 3 then 2 when 4 then 3 else 4 end) as level from n",
    )
    add(f"exp1d_toposort_{_how}", lambda s, d, h=_how: structure.toposort(graphs.order_chain(s, d), h), O.CHAIN)
