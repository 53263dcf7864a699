"""Algorithms on classes of twins: nodes with the same neighbours, themselves included, are one weighted node.

What a graph has per node or pair is the same for all members of a class, so sums over neighbours are sums over classes times
their sizes, and no pair of two members is made. Pairs are expanded at the end alone, where a result consists of them."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.semiring import MIN_PLUS
from ..plans.loop import Stats
from ..plans.storage import cut, cut_with, drop
from .ranking import values
from .traversal import relax


#: A group of more classes is wide: its members meet over bundles, not as pairs.
WIDE = 64


@dataclass(frozen=True)
class Bundles:
    """Adjacent classes, themselves included, without a pair of two members of a wide group.

    Classes in the same wide groups are one bundle: ``of`` (class, bundle). ``near`` (src, dst) are bundles with a wide group in common, also
    each and itself; ``rest`` (src, dst) are the adjacent classes that their bundles do not join. ``classes`` is their number.

    Of counted classes both have ``ew``, the number of common groups: of bundles the wide ones, of ``rest`` all. ``rest`` has all classes with another
    group in common then, and a flag ``inner`` if their bundles are near, too."""

    of: DataFrame
    near: DataFrame
    rest: DataFrame
    classes: int

    def summed(self, held: DataFrame, *by: str) -> DataFrame:
        """(class, *by, n): sums of ``held`` (class, *by, n) over adjacent classes and the class itself."""
        rest = self.rest.join(values(held.withColumnRenamed("class", "dst"), self.classes), "dst").select(F.col("src").alias("class"), *by, "n")
        inside = self.of.join(held, "class").groupBy(F.col("bundle").alias("dst"), *by).agg(F.sum("n").alias("n"))
        met = self.near.join(inside, "dst").groupBy(F.col("src").alias("bundle"), *by).agg(F.sum("n").alias("n"))
        wide = self.of.join(met, "bundle").select("class", *by, "n")
        return rest.unionByName(wide).groupBy("class", *by).agg(F.sum("n").alias("n"))


@dataclass(frozen=True)
class Classes:
    """``members`` (id, class); ``sizes`` (class, w); ``sets`` (class, grp). What joins classes is made when it is asked for."""

    members: DataFrame
    sizes: DataFrame
    sets: DataFrame
    counted: bool = False

    @cached_property
    def pairs(self) -> DataFrame:
        """(src, dst) of adjacent classes, both ways, and with ``w`` > 1 also of a class and itself; if ``counted`` with ``ew``, their common groups."""
        own = self.sets.groupBy("class").agg(F.count("*").alias("ew")) if self.counted else self.sizes
        own = own.join(self.sizes.where("w > 1").select("class"), "class", "left_semi").withColumns({"src": F.col("class"), "dst": F.col("class")})
        met = self.spread(self.sizes.select(F.col("class").alias("id"), "class"))
        return cut(met.unionByName(own.select(*met.columns)))

    def spread(self, members: DataFrame, rest: DataFrame | None = None) -> DataFrame:
        """(src, dst) of two ``members`` (id, class) in adjacent classes or in one; if ``counted`` with ``ew``. No pair is made twice: those over wide
        groups come from bundles, without the classes that ``rest`` has. ``rest`` may be what is left of it, if classes are not counted."""
        b, more = self.bundles, ["ew"] if self.counted else []
        inside = b.of.join(members, "class").select("id", F.col("bundle").alias("class"), F.col("class").alias("own"))
        wide = expand(b.near, inside, *more, but=b.rest.where("inner") if self.counted else None)
        return wide.unionByName(expand(b.rest if rest is None else rest, members, *more))

    @cached_property
    def bundles(self) -> Bundles:
        wide = cut(self.sets.groupBy("grp").agg(F.count("*").alias("n")).where(F.col("n") > WIDE).select("grp"))
        of, groups = grouped(self.sets.join(wide, "grp", "left_semi").select(F.col("class").alias("id"), "grp"))
        of = of.select(F.col("id").alias("class"), F.col("class").alias("bundle"))
        near = groups.select("grp", F.col("class").alias("src")).join(groups.select("grp", F.col("class").alias("dst")), "grp")
        near = cut(near.groupBy("src", "dst").agg(F.count("*").alias("ew")) if self.counted else near.select("src", "dst").distinct())
        few = self.sets.join(wide, "grp", "left_anti")
        met = few.select("grp", F.col("class").alias("src")).join(few.select("grp", F.col("class").alias("dst")), "grp")
        met = met.groupBy("src", "dst").agg(F.count("*").alias("few")) if self.counted else met.select("src", "dst").distinct()
        for end in ("src", "dst"):
            met = met.join(of.select(F.col("class").alias(end), F.col("bundle").alias(f"_{end}")), end, "left")
        named = near.withColumnsRenamed({"src": "_src", "dst": "_dst"})
        if self.counted:
            rest = met.join(named, ["_src", "_dst"], "left").select("src", "dst", (F.col("few") + F.coalesce("ew", F.lit(0))).alias("ew"), F.col("ew").isNotNull().alias("inner"))
        else:
            rest = met.join(named, ["_src", "_dst"], "left_anti").select("src", "dst")
        rest = cut(rest)
        return Bundles(of, near, rest, self.sizes.count())

    def degrees(self) -> DataFrame:
        """(class, w, degree): a member's neighbours."""
        met = self.bundles.summed(self.sizes.select("class", F.col("w").alias("n")))
        return self.sizes.join(met, "class").select("class", "w", (F.col("n") - 1).alias("degree"))

    def arcs(self) -> DataFrame:
        """(src, dst, n): a member of src has n neighbours in dst."""
        to = self.sizes.select(F.col("class").alias("dst"), "w")
        return self.pairs.join(to, "dst").select("src", "dst", (F.col("w") - F.when(F.col("src") == F.col("dst"), 1).otherwise(0)).alias("n"))


def maximal(members: DataFrame) -> DataFrame:
    """Memberships (id, grp) without the groups that lie inside another one (of equal ones the smallest stays): the same graph."""
    size = members.groupBy("grp").agg(F.count("*").alias("n"))
    a = members.join(size, "grp")
    b = a.select("id", F.col("grp").alias("in"), F.col("n").alias("m"))
    larger = (F.col("n") < F.col("m")) | ((F.col("n") == F.col("m")) & (F.col("grp") > F.col("in")))
    inside = a.join(b, "id").where(larger).groupBy("grp", "in", "n").agg(F.count("*").alias("met")).where("met = n").select("grp").distinct()
    return members.join(inside, "grp", "left_anti").select("id", "grp")


def grouped(members: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(id, class) and (class, grp): nodes of the same groups are one class, named by its smallest."""
    each = cut(members.groupBy("id").agg(F.sort_array(F.collect_set("grp")).alias("sets")))
    named = cut(each.groupBy("sets").agg(F.min("id").alias("class")))
    return cut(each.join(named, "sets").select("id", "class")), cut(named.select("class", F.explode("sets").alias("grp")))


def _classes(members: DataFrame, counted: bool) -> Classes:
    of, sets = grouped(members)
    return Classes(of, cut(of.groupBy("class").agg(F.count("*").alias("w"))), sets, counted)


def twins(members: DataFrame) -> Classes:
    """Classes of the graph of memberships (id, grp) without the number of common groups."""
    return _classes(cut(maximal(members)), False)


def alike(members: DataFrame) -> Classes:
    """Classes of nodes with the same groups; ``pairs`` has ``ew`` too, the number of groups that members of src and dst have in common."""
    return _classes(members, True)


def edges(members: DataFrame) -> DataFrame:
    """(src, dst, ew): pairs of nodes with the number of groups they have in common."""
    c = alike(members)
    return c.spread(c.members)


def paths(members: DataFrame, source: int) -> DataFrame:
    """(id, dist): as ``traversal.sssp`` where an edge is as long as the number of common groups.

    A shortest path needs one node of a class, but for the source's own: its class starts with the step to another member."""
    c = alike(members)
    own = c.members.where(F.col("id") == source).select("id", F.col("class").alias("src"))
    start = c.pairs.join(F.broadcast(own), "src").select(F.col("dst").alias("id"), F.col("ew").alias("vw"))
    far = relax(c.pairs.where("src <> dst"), start, MIN_PLUS)
    there = c.members.where(F.col("id") != source).join(far.select(F.col("id").alias("class"), F.col("vw").alias("dist")), "class").select("id", "dist")
    return own.select("id", F.lit(0).cast("long").alias("dist")).unionByName(there)


def degree_distribution(c: Classes) -> DataFrame:
    return c.degrees().groupBy("degree").agg(F.sum("w").alias("nodes"))


def core_numbers(c: Classes) -> DataFrame:
    """(class, core): the limit of h-indices. A class's value is the largest h such that its members have h neighbours of value h or more."""
    arcs = cut(c.arcs())
    now = cut(arcs.groupBy(F.col("src").alias("class")).agg(F.sum("n").alias("core")))
    upto = F.sum("n").over(Window.partitionBy("src").orderBy(F.col("core").desc()))
    while True:
        met = arcs.join(now.select(F.col("class").alias("dst"), "core"), "dst").withColumn("upto", upto)
        new = met.groupBy(F.col("src").alias("class")).agg(F.max(F.least("core", "upto")).alias("new")).join(now, "class")
        old = now
        now, seen = cut_with(new.select("class", F.col("new").alias("core"), (F.col("new") != F.col("core")).alias("changed")), changed=F.count(F.when(F.col("changed"), 1)))
        drop(old)
        if not seen["changed"]:
            drop(arcs)
            return now.select("class", "core")


def core_sizes(c: Classes) -> DataFrame:
    """(core, n): how many nodes have each core number."""
    return core_numbers(c).join(c.sizes, "class").groupBy(F.col("core").cast("int").alias("core")).agg(F.sum("w").alias("n"))


def kcore_pairs(c: Classes, k: int, strict: bool = True) -> DataFrame:
    """(src, dst): as ``structure.kcore`` of the undirected graph; its nodes are those of a core number above k (k or more)."""
    core = core_numbers(c).where(F.col("core") > k if strict else F.col("core") >= k).select("class")
    return c.spread(c.members.join(core, "class", "left_semi"))


#: Ids of a class that are expanded together; a larger class is several parts, dealt over tasks.
PART = 256
#: Pairs of nodes that a task makes, about.
DEALT = 4_000_000


def expand(pairs: DataFrame, members: DataFrame, *more: str, but: DataFrame | None = None) -> DataFrame:
    """(src, dst, *more): pairs of members of each pair of classes, a node and itself apart.

    Classes meet as lists of ``PART`` ids at most. The lists are dealt over tasks of some ``DEALT`` pairs each, and pairs are made where they are read:
    no exchange moves them. ``but`` (src, dst) leaves out the pairs of members whose ``own`` (a column of members) are src and dst."""
    entry = F.struct("own", "id") if but is not None else F.struct("id")
    lists = cut(members.groupBy("class").agg(F.sort_array(F.collect_list(entry)).alias("all")).withColumn("last", F.expr(f"cast((size(all) - 1) div {PART} as int)")))
    parts = lists.select("class", F.posexplode(F.expr(f"transform(sequence(0, last), i -> slice(all.id, i * {PART} + 1, {PART}))")).alias("part", "ids"))
    named = pairs.select(F.col("src").alias("_src"), F.col("dst").alias("_dst"), *more)
    for end in ("_src", "_dst"):
        named = named.join(lists.select(F.col("class").alias(end), F.col("last").alias(f"{end}_last"), F.size("all").cast("long").alias(f"{end}_n")), end)
    named, made = cut_with(named, pairs=F.sum(F.col("_src_n") * F.col("_dst_n")))
    named = named.select("_src", "_dst", F.explode(F.expr("sequence(0, _src_last)")).alias("_src_part"), "_dst_last", *more)
    named = named.select("_src", "_dst", "_src_part", F.explode(F.expr("sequence(0, _dst_last)")).alias("_dst_part"), *more)
    if but is not None:
        named = named.join(_holes(but, lists), ["_src", "_dst", "_src_part", "_dst_part"], "left")
    for end in ("_src", "_dst"):
        named = named.join(parts.select(F.col("class").alias(end), F.col("part").alias(f"{end}_part"), F.col("ids").alias(f"{end}_ids")), [end, f"{end}_part"])
    kept = ["_dst_ids", *more] if but is None else ["_dst_ids", "holes", *more]
    named = named.select("_src_ids", *kept).repartition(max(1, -(-(made["pairs"] or 0) // DEALT)))
    named = named.select(F.posexplode("_src_ids").alias("_at", "src"), *kept)
    if but is not None:
        row = "filter(holes, h -> _at between h.top and h.bottom)"
        left = f"filter(_dst_ids, (id, i) -> not exists({row}, h -> i between h.left and h.right))"
        named = named.withColumn("_dst_ids", F.expr(f"case when holes is null or size({row}) = 0 then _dst_ids else {left} end"))
    return named.select("src", F.explode("_dst_ids").alias("dst"), *more).where("src <> dst")


def _holes(but: DataFrame, lists: DataFrame) -> DataFrame:
    """(_src, _dst, _src_part, _dst_part, holes): the places that pairs of ``own`` have in pairs of parts, as rectangles. An ``own`` is in one class."""
    spans = lists.select("class", F.posexplode("all.own").alias("at", "own")).withColumn("part", F.expr(f"cast(at div {PART} as int)")).withColumn("at", F.col("at") % PART)
    spans = cut(spans.groupBy("own", "class", "part").agg(F.min("at").alias("first"), F.max("at").alias("last")))
    side = lambda end, a, b: spans.select(F.col("own").alias(end), F.col("class").alias(f"_{end}"), F.col("part").alias(f"_{end}_part"), F.col("first").alias(a), F.col("last").alias(b))
    met = but.select("src", "dst").join(side("src", "top", "bottom"), "src").join(side("dst", "left", "right"), "dst")
    return met.groupBy("_src", "_dst", "_src_part", "_dst_part").agg(F.collect_list(F.struct("top", "bottom", "left", "right")).alias("holes"))


def _closed(up: DataFrame) -> DataFrame:
    """(a, b, c) once a triangle of three classes; ``up`` (src, dst) has each pair once, without cycles."""
    two = up.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(up.select(F.col("src").alias("a"), F.col("dst").alias("c")), "a").where("b <> c")
    return two.join(up.select(F.col("src").alias("b"), F.col("dst").alias("c")), ["b", "c"])


def _upwards(pairs: DataFrame) -> DataFrame:
    """Each pair of two classes once, from the smaller degree to the larger."""
    arcs = pairs.where("src <> dst")
    d = arcs.groupBy("src").agg(F.count("*").alias("d"))
    met = arcs.join(d.withColumnRenamed("d", "ds"), "src").join(d.select(F.col("src").alias("dst"), F.col("d").alias("dd")), "dst")
    return cut(met.where("ds < dd or (ds = dd and src < dst)").select("src", "dst"))


def triangle_count(c: Classes) -> DataFrame:
    """(n): triangles over three, two and one class."""
    w = lambda name: c.sizes.select(F.col("class").alias(name), F.col("w").alias(f"w{name}"))
    three = _closed(_upwards(c.pairs)).join(w("a"), "a").join(w("b"), "b").join(w("c"), "c").select((F.col("wa") * F.col("wb") * F.col("wc")).alias("n"))
    two = c.pairs.where("src <> dst").join(w("src"), "src").join(w("dst"), "dst").select(F.expr("wsrc * (wsrc - 1) div 2 * wdst").alias("n"))
    one = c.sizes.select(F.expr("w * (w - 1) div 2 * (w - 2) div 3").alias("n"))
    return three.unionByName(two).unionByName(one).agg(F.coalesce(F.sum("n"), F.lit(0).cast("long")).alias("n"))


def ktruss(c: Classes, k: int) -> DataFrame:
    """(src, dst), src < dst: as ``structure.ktruss``. All pairs of members of two classes, or inside one, stay or go together.

    A group of k nodes or more is a truss by itself: each of its pairs has k - 2 neighbours in it, and all stay. So only pairs without
    such a group in common are ``open`` and are counted, round by round, with all neighbours that are left."""
    w = lambda name: c.sizes.select(F.col("class").alias(name), F.col("w").alias(f"w{name}"))
    size = c.sets.join(c.sizes, "class").groupBy("grp").agg(F.count("*").alias("n"), F.sum("w").alias("w"))
    held = c.sets.join(size.where((F.col("n") <= WIDE) & (F.col("w") >= k)), "grp", "left_semi")
    sure = held.withColumnRenamed("class", "src").join(held.withColumnRenamed("class", "dst"), "grp").select("src", "dst").distinct()
    bundled = k <= WIDE + 1  # a wide group has as many nodes, so pairs over bundles stay
    rest = c.bundles.rest.join(w("src"), "src").where("src <> dst or wsrc > 1").select("src", "dst") if bundled else c.pairs
    open_, seen = cut_with(rest.join(sure, ["src", "dst"], "left_anti"), rows=F.count(F.lit(1)))
    now, n = c.pairs, seen["rows"]
    gone = None
    while n:
        d = cut(now.where("src <> dst").join(w("dst"), "dst").groupBy("src").agg(F.count("*").alias("d"), F.sum("wdst").alias("m")))
        both = open_.where("src <> dst").join(d.select("src", F.col("d").alias("ds")), "src").join(d.select(F.col("src").alias("dst"), F.col("d").alias("dd")), "dst")
        up = cut(both.where("ds < dd or (ds = dd and src < dst)").select(F.col("src").alias("a"), F.col("dst").alias("b")))
        two = up.join(now.select(F.col("src").alias("a"), F.col("dst").alias("c")), "a").where("a <> c and b <> c")
        over = two.join(now.select(F.col("src").alias("b"), F.col("dst").alias("c")), ["b", "c"]).join(w("c"), "c").select("a", "b", F.col("wc").alias("n"))
        loops = now.where("src = dst").select(F.col("src").alias("class")).join(c.sizes, "class")  # pairs inside a class that are left
        for end in ("a", "b"):
            over = over.unionByName(up.join(loops.select(F.col("class").alias(end), (F.col("w") - 1).alias("n")), end).select("a", "b", "n"))
        cross = up.join(over.groupBy("a", "b").agg(F.sum("n").alias("n")), ["a", "b"], "left").select(F.col("a").alias("src"), F.col("b").alias("dst"), F.coalesce("n", F.lit(0)).alias("n"))
        inner = open_.where("src = dst").join(w("src"), "src").join(d.select("src", "m"), "src", "left").select("src", "dst", (F.col("wsrc") - 2 + F.coalesce("m", F.lit(0))).alias("n"))
        few = cross.unionByName(inner).where(F.col("n") < k - 2).select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("s")).select("s.*").distinct()
        new, seen = cut_with(few, rows=F.count(F.lit(1)))
        drop(d, up)
        if not seen["rows"]:
            break
        n -= seen["rows"]
        old, open_ = open_, cut(open_.join(new, ["src", "dst"], "left_anti"))
        drop(old)
        gone, old = cut(new if gone is None else gone.unionByName(new)), gone
        drop(old, new)
        now = c.pairs.join(gone, ["src", "dst"], "left_anti")
    if bundled:
        rest = c.bundles.rest if gone is None else c.bundles.rest.join(gone, ["src", "dst"], "left_anti")
        return c.spread(c.members, rest).where("src < dst")
    return expand(now, c.members).where("src < dst")


def pagerank(c: Classes, iters: int = 15, d: float = 0.85) -> DataFrame:
    """(id, rank): as ``ranking.pagerank`` with teleporting from equal ranks."""
    n = c.members.count()
    now, part = cut(c.degrees().withColumn("rank", F.lit(1.0 / max(n, 1)))), F.col("rank") / F.col("degree")
    for _ in range(iters):
        sent = c.bundles.summed(now.select("class", (F.col("w") * part).alias("n")))
        old, now = now, cut(now.join(sent, "class").select("class", "w", "degree", (d * (F.col("n") - part) + (1 - d) / n).alias("rank")))
        drop(old)
    return c.members.join(now, "class").select("id", "rank")


def hits(c: Classes, iters: int = 15) -> DataFrame:
    """(id, hub, authority): as ``ranking.hits`` of the undirected graph."""
    now = cut(c.sizes.select("class", "w", F.lit(1.0).alias("hub"), F.lit(1.0).alias("authority")))

    def spread(df: DataFrame, name: str, out: str, seen: float) -> tuple[DataFrame, float]:
        """``out`` of each class from its neighbours' ``name``, which is divided by ``seen``; and the length of ``out``."""
        df = df.withColumn(name, F.col(name) / F.lit(seen))
        sent = c.bundles.summed(df.select("class", (F.col("w") * F.col(name)).alias("n")))
        made = df.drop(out).join(sent, "class").withColumn(out, F.col("n") - F.col(name)).drop("n")
        made, square = cut_with(made, s=F.sum(F.col("w") * F.col(out) * F.col(out)))
        return made, float(square["s"] or 1) ** 0.5

    hub = 1.0
    for _ in range(iters):
        old, (now, authority) = now, spread(now, "hub", "authority", hub)
        drop(old)
        old, (now, hub) = now, spread(now, "authority", "hub", authority)  # authorities are divided by their length here
        drop(old)
    return c.members.join(now, "class").select("id", (F.col("hub") / F.lit(hub)).alias("hub"), "authority")


def majority_labels(c: Classes, labels: DataFrame, iters: int = 15, stats: Stats | None = None) -> DataFrame:
    """(id, label): as ``structure.majority_labels``. A class's votes are counted once; each member leaves out its own.

    Members of a class that have the same label go on alike, so a round holds each class and first label once, with its members."""
    stats = stats if stats is not None else Stats()
    first = cut(labels.join(c.members, "id").select("id", "class", F.col("label").cast("long").alias("first")))
    now = cut(first.groupBy("class", "first").agg(F.count("*").alias("members")).withColumn("label", F.col("first")))
    for _ in range(iters):
        held = now.groupBy("class", "label").agg(F.sum("members").alias("n"))
        votes = c.bundles.summed(held, "label").withColumnRenamed("label", "other")
        mine = F.col("n") - F.when(F.col("other") == F.col("label"), 1).otherwise(0)
        best = now.join(votes, "class").withColumn("n", mine).where("n > 0").groupBy("class", "first", "members", "label").agg(F.max_by("other", F.struct("n", -F.col("other"))).alias("new"))
        old = now
        changed = F.when(F.col("changed"), F.col("members"))
        made, seen = cut_with(best.select("class", "first", "members", F.col("new").alias("label"), (F.col("new") != F.col("label")).alias("changed")), rows=F.sum("members"), changed=F.sum(changed))
        drop(old)
        now = made.drop("changed")
        now.table_path = made.table_path
        stats.tick(seen["rows"] or 0, seen["changed"] or 0)
        if not seen["changed"]:
            break
    stats.status = "done"
    return first.join(now.select("class", "first", "label"), ["class", "first"]).select("id", "label")


_NONE = np.iinfo(np.int64).max


class _Matcher:
    """Pairs off nodes by edges in order: larger weight, smaller low id, smaller high id. Edges are those of classes.

    Members of a class are adjacent by a weight that no edge of theirs exceeds, so when edges of that weight are through, one of them
    is free at most. A pair's round is one more than the latest round that took a neighbour which either end would have preferred."""

    def __init__(self, names: np.ndarray, ids: np.ndarray):
        order = np.lexsort((ids, names))
        self.ids, names = ids[order], names[order]
        self.names, self.start, w = np.unique(names, return_index=True, return_counts=True)
        self.end = self.start + w
        self.low, self.high = self.ids[self.start], self.ids[self.end - 1]
        self.round = np.zeros(len(ids), np.int64)  # of each member; 0: free
        self.latest = np.zeros(len(w), np.int64)  # round of each class
        self.need = np.zeros(len(w), np.int64)  # latest round that took a preferred neighbour of the class's free member
        self.free = np.where(w == 1, self.low, _NONE)  # the free member that comes next
        self.ahead = w > 1  # its members' own weight is still to come
        self.pairs: list[tuple[int, int, int]] = []

    def place(self, c: int, id_: int) -> int:
        return int(self.start[c] + np.searchsorted(self.ids[self.start[c] : self.end[c]], id_))

    def after(self, c: int, at: int) -> int:
        """The first free member of a class from a place on."""
        open_ = self.round[at : self.end[c]] == 0
        k = int(open_.argmax()) if len(open_) else 0
        return int(self.ids[at + k]) if len(open_) and open_[k] else _NONE

    def before(self, near: np.ndarray, bound: int) -> int:
        """The latest round of members below ``bound`` of some classes."""
        low = near[self.low[near] < bound]
        whole = self.high[low] < bound
        out = int(self.latest[low[whole]].max(initial=0))
        for c in low[~whole]:
            if self.latest[c] > out:
                out = max(out, int(self.round[self.start[c] : self.place(c, bound)].max(initial=0)))
        return out

    def level(self, src: np.ndarray, dst: np.ndarray) -> None:
        """All edges of one weight: pairs of places of classes, each once; a class and itself where its members are adjacent by it."""
        own = src[src == dst]
        several = set(own.tolist())
        self.free[own] = self.low[own]
        some = src != dst
        a, b = np.concatenate((src[some], dst[some])), np.concatenate((dst[some], src[some]))
        open_ = self.free[a] != _NONE
        a, b = a[open_], b[open_]
        order = np.argsort(a, kind="stable")
        a, b = a[order], b[order]
        del order
        heads, at = np.unique(a, return_index=True)
        upto = np.append(at[1:], len(a))[: len(at)]
        where = {int(c): (int(x), int(y)) for c, x, y in zip(heads, at, upto, strict=True)}
        alone = heads[~np.isin(heads, own)]
        turn_ids = np.concatenate([self.free[alone], *(self.ids[self.start[c] : self.end[c]] for c in own)])
        turn_of = np.concatenate([alone, np.repeat(own, self.end[own] - self.start[own])])
        settled: set[int] = set()  # a class whose member found nobody finds nobody later
        for k in np.argsort(turn_ids, kind="stable"):
            u, c = int(turn_ids[k]), int(turn_of[k])
            i = self.place(c, u)
            if c in several and self.free[c] == u:
                self.free[c] = self.after(c, i + 1)
            if self.round[i] or c in settled:
                continue
            x, y = where.get(c, (0, 0))
            near = b[x:y]
            met = self.free[near]
            met = np.where(met > u, met, _NONE)
            best = int(met.argmin()) if len(met) else -1
            v, d = (int(met[best]), int(near[best])) if best >= 0 else (_NONE, -1)
            if c in several and self.free[c] < v:
                v, d = int(self.free[c]), c
            if v == _NONE:
                settled.add(c)
                continue
            j = self.place(d, v)
            x, y = where.get(d, (0, 0))
            r = 1 + max(int(self.need[c]), int(self.need[d]), self.before(near, v), self.before(b[x:y], u))
            for e, bound in ((c, v), (d, u)):
                if e in several:
                    r = max(r, 1 + int(self.round[self.start[e] : self.place(e, bound)].max(initial=0)))
            self.round[[i, j]] = r
            for e, id_, at_ in ((c, u, i), (d, v, j)):
                self.latest[e] = max(int(self.latest[e]), r)
                if e not in several:
                    self.free[e] = _NONE
                elif self.free[e] == id_:
                    self.free[e] = self.after(e, at_ + 1)
            self.pairs.append((u, v, r))
        for c in own:
            self.free[c] = self.after(c, int(self.start[c]))
            self.need[c], self.ahead[c] = self.latest[c], False
        if len(a):
            self.need[heads] = np.maximum(self.need[heads], np.maximum.reduceat(self.latest[b], at))


def _matched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(level, a, b) in falling levels: first the members (class, id) without level, then pairs of classes by weight."""
    members, pairs, now, matcher = [], [], None, None
    number = lambda column: column.to_numpy(zero_copy_only=False)

    def through() -> None:
        matcher.level(*(np.concatenate(x) for x in zip(*pairs, strict=True)))
        pairs.clear()

    for batch in batches:
        first = batch.column(0).null_count  # members come first
        if first:
            members.append((number(batch.column(1))[:first], number(batch.column(2))[:first]))
        if first == batch.num_rows:
            continue
        if matcher is None:
            matcher = _Matcher(*(np.concatenate(x) for x in zip(*members, strict=True)))
            members.clear()
        level, src, dst = (number(batch.column(i).slice(first)) for i in range(3))
        src, dst = (np.searchsorted(matcher.names, x).astype(np.int32) for x in (src, dst))
        edge = np.flatnonzero(np.diff(level)) + 1
        for lo, hi in zip([0, *edge], [*edge, len(level)], strict=True):
            if now is not None and level[lo] != now:
                through()
            now = level[lo]
            s, t = src[lo:hi], dst[lo:hi]
            kept = (matcher.free[s] != _NONE) | (matcher.free[t] != _NONE) | matcher.ahead[s] | matcher.ahead[t]
            pairs.append((s[kept], t[kept]))
    if pairs:
        through()
    out = np.array(matcher.pairs if matcher is not None else [], np.int64).reshape(-1, 3)
    yield pa.RecordBatch.from_arrays([pa.array(out[:, 0]), pa.array(out[:, 1]), pa.array(out[:, 2].astype(np.int32))], ["a", "b", "round"])


def matching(members: DataFrame) -> DataFrame:
    """(a, b, round): as ``structure.node_matching`` by edges, where an edge weighs as much as the number of common groups.

    Which pairs there are depends on the order of ids among edges of one weight, so one task goes through the pairs of classes in that
    order. It holds the nodes and, of one weight at a time, the pairs of which a class has a free node; Spark makes and sorts them."""
    c = alike(members)
    rows = c.members.select(F.lit(None).cast("long").alias("level"), F.col("class").alias("a"), F.col("id").alias("b"))
    rows = rows.unionByName(c.pairs.where("src <= dst").select(F.col("ew").cast("long").alias("level"), F.col("src").alias("a"), F.col("dst").alias("b")))
    return rows.repartition(1).sortWithinPartitions(F.col("level").desc_nulls_first()).mapInArrow(_matched, "a long, b long, round int")
