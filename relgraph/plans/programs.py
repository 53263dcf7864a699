"""Loop bodies of the algorithms as operators: input of the safety test and of the cost model."""

from __future__ import annotations

#: name: (recursive relations, operators of one round)
PROGRAMS: dict[str, tuple[tuple[str, ...], tuple[tuple[str, ...], ...]]] = {
    "closure linear": (("paths",), (("join", "longer", "paths", "arcs"), ("project", "ends", "longer"), ("union", "paths", "paths", "ends"))),
    "closure squaring": (("paths",), (("join", "longer", "paths", "paths"), ("project", "ends", "longer"), ("union", "paths", "paths", "ends"))),
    "breadth first": (("visited",), (("matvec", "sent", "arcs", "visited"), ("ubu", "visited", "visited", "sent"))),
    "weak components": (("labels",), (("matvec", "sent", "arcs", "labels"), ("ubu", "labels", "labels", "sent"))),
    "shortest paths": (("dist",), (("matvec", "sent", "arcs", "dist"), ("ubu", "dist", "dist", "sent"))),
    "all shortest paths": (("dist",), (("matmat", "longer", "dist", "dist"), ("ubu", "dist", "dist", "longer"))),
    "pagerank": (("rank",), (("matvec", "sent", "arcs", "rank"), ("ubu", "rank", "rank", "sent"))),
    "restart rank": (("rank",), (("matvec", "sent", "arcs", "rank"), ("join", "mixed", "sent", "restart"), ("ubu", "rank", "rank", "mixed"))),
    "hits": (("both",), (("project", "hubs", "both"), ("matvec", "authorities", "arcs", "hubs"), ("matvec", "new_hubs", "arcs", "authorities"), ("join", "pair", "new_hubs", "authorities"), ("group", "norms", "pair"), ("product", "scaled", "pair", "norms"), ("ubu", "both", "both", "scaled"))),
    "simrank": (("alike",), (("matmat", "half", "inlinks", "alike"), ("matmat", "full", "half", "inlinks"), ("join", "with_diagonal", "full", "identity"), ("ubu", "alike", "alike", "with_diagonal"))),
    "topological order": (("sorted",), (("group", "next_level", "sorted"), ("anti", "left", "nodes", "sorted"), ("join", "open", "arcs", "left"), ("anti", "ready", "left", "open"), ("product", "layer", "ready", "next_level"), ("union", "sorted", "sorted", "layer"))),
    "keyword search": (("masks",), (("matvec", "sent", "arcs", "masks"), ("ubu", "masks", "masks", "sent"))),
    "majority labels": (("labels",), (("matvec", "votes", "arcs", "labels"), ("group", "best", "votes"), ("ubu", "labels", "labels", "best"))),
    "independent set": (("chosen",), (("semi", "near", "arcs", "chosen"), ("anti", "free", "nodes", "chosen"), ("anti", "left", "free", "near"), ("matvec", "lowest", "arcs", "left"), ("join", "won", "left", "lowest"), ("union", "chosen", "chosen", "won"))),
    "node matching": (("pairs",), (("anti", "free", "arcs", "pairs"), ("matvec", "best", "free", "weights"), ("join", "mutual", "best", "best"), ("union", "pairs", "pairs", "mutual"))),
    "k-core": (("rest",), (("group", "degree", "rest"), ("select", "enough", "degree"), ("semi", "by_source", "rest", "enough"), ("semi", "by_target", "by_source", "enough"), ("ubu", "rest", "rest", "by_target"))),
    "markov clusters": (("flow",), (("matmat", "wide", "flow", "flow"), ("group", "sums", "wide"), ("join", "sharp", "wide", "sums"), ("ubu", "flow", "flow", "sharp"))),
    "bisimulation": (("blocks",), (("matvec", "ends", "arcs", "blocks"), ("join", "signs", "blocks", "ends"), ("group", "names", "signs"), ("ubu", "blocks", "blocks", "names"))),
}

#: Bodies that have no single answer, with the recursive relations read as they come to be in the round.
UNSAFE: dict[str, tuple[tuple[str, ...], tuple[tuple[str, ...], ...]]] = {
    "hubs of this round": ((), (("matvec", "authorities", "arcs", "hubs+"), ("matvec", "hubs", "arcs", "authorities"))),
}

#: What the relations of a body have at most, where that is not a row a node: arcs "m", pairs of nodes "nn", one row "1".
SIZES: dict[str, str] = {"arcs": "m", "inlinks": "m", "open": "m", "dist": "nn", "longer": "nn", "alike": "nn", "half": "nn", "full": "nn", "with_diagonal": "nn", "norms": "1", "next_level": "1"}


def rows_read(program: tuple[tuple[str, ...], ...], nodes: int, arcs: int) -> dict[str, int]:
    """Rows that the operators of each kind read at most in a round, on a graph of so many nodes and arcs."""
    of, out = {"m": arcs, "n": nodes, "nn": nodes * nodes, "1": 1}, {}
    for operator, _, *inputs in program:
        out[operator] = out.get(operator, 0) + sum(of[SIZES.get(x.rstrip("+"), "n")] for x in inputs)
    return out
