"""Mix sources to target weights by entropy balancing. DataFrame operations only.

Each source has a target of words. Documents get rates between 0 and ``MOST`` copies that stay
as near as possible, in entropy, to one copy each under the constraint that the source's rated
words meet its target. The convex dual has one multiplier a source, and its solution tilts the
odds of a rate exponentially by the document's size: rate / (MOST - rate) = exp(multiplier *
size / mean). Newton's iterations, kept inside a shrinking bracket, solve the dual; each is one
aggregate over the table of (source, size) counts, which holds all documents.

Rates become copies by systematic rounding from the largest size down, which leaves an error of
a document or so a source, and two steps move copies of one size so that the error nearly goes.
Within a size, documents with the smallest hashes of doc_id and text get the odd copies, and of rows that are
equal in both as many as are missing, by their places in the table as written once. Nothing is
random, and which texts are taken how often does not depend on how the rows are dealt out, so reruns agree.

Defined cases: a null text has size 0; a document of size 0 is taken once; a very long text is one document of its size; a null
source is a source of its own, last in order; rows that repeat a doc_id, or have none, are mixed as rows, and targets are met
with them too; an empty table gives no rows; sources of no words have target 0; input columns of any name pass unchanged.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.order import numbered
from ..plans.storage import cut, drop

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST = 2
TOLERANCE = 1e-9
MAX_ROUNDS = 60
#: Classes of (source, size) that may be broadcast, about 60 bytes each; beyond it they are joined by shuffle.
BROADCAST_CLASSES = 300_000
SPAN = float(1 << 48)
#: Rows of a slice that are counted by their hash.
SLICE = 256


def sized(docs: DataFrame, whole: bool = False) -> DataFrame:
    """(source_key, size, u, row) and doc_id, or all columns as ``doc``: the key never is null, u is a hash in 48 bits, row a number."""
    kept = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("doc") if whole else F.col("doc_id").cast("long").alias("doc_id")
    return docs.select(kept, source_key().alias("source_key"), size_of().alias("size"), spread().alias("u"), F.monotonically_increasing_id().alias("row"))


def source_key() -> Column:
    return F.coalesce(F.concat(F.lit("s"), F.col("source").cast("string")), F.lit("z"))


def size_of() -> Column:
    return F.coalesce(F.regexp_count(F.col("text").cast("string"), F.lit(WORD)), F.lit(0)).cast("long")


def spread() -> Column:
    return F.pmod(F.xxhash64(F.lit("mix"), F.col("doc_id").cast("long"), F.col("text").cast("string")), F.lit(1 << 48))


def targets(counts: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: int = MOST) -> DataFrame:
    """(source_key, source_size, target, mean): targets share the total by weight below each source's ceiling.

    A round fills the sources whose share exceeds their ceiling and shares the rest anew by weight; a few rounds, each one
    aggregate over sources, end it. Sources are numbered in order by ranges, so there may be very many."""
    one = counts.groupBy("source_key").agg(
        F.sum(F.col("n") * F.col("size")).alias("source_size"), F.sum(F.col("n") * F.col("size").cast("double") * F.col("size")).alias("squares")
    )
    one = numbered(one, "source_key", name="turn")
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.col("turn") % len(weights) + 1).cast("int")).cast("double")
    one = one.withColumn("weight", weight).withColumn("ceiling", F.lit(float(most)) * F.col("source_size"))
    one = cut(one.withColumn("ratio", F.col("ceiling") / F.col("weight")))
    goal, level, seen = share * float(one.agg(F.sum("source_size")).first()[0] or 0), 0.0, None
    while level != seen:
        # sources whose ceiling lies below the level are full, the others share what is left
        full, seen = F.col("ratio") < level, level
        row = one.agg(F.sum(F.when(full, F.col("ceiling")).otherwise(0.0)).alias("held"), F.sum(F.when(full, 0.0).otherwise(F.col("weight"))).alias("weight")).first()
        level = max(level, (goal - row.held) / row.weight) if row.weight else level
    one = one.withColumn("target", F.when(F.col("ratio") < level, F.col("ceiling")).otherwise(F.least(F.col("ceiling"), level * F.col("weight"))))
    mean = F.when(F.col("source_size") > 0, F.col("squares") / F.col("source_size")).otherwise(1.0)
    return one.select("source_key", "source_size", "target", mean.alias("mean"))


def _rate(most: int) -> Column:
    tilt = F.col("multiplier") * F.col("size") / F.col("mean")
    odd = F.lit(float(most)) / (1 + (most - 1) * F.exp(-tilt))
    return F.when(F.col("target") >= most * F.col("source_size") * (1 - 1e-12), F.lit(float(most))).otherwise(odd)


def solve(counts: DataFrame, goals: DataFrame, most: int = MOST) -> DataFrame:
    """``goals`` with the multiplier of each source."""
    free = (F.col("target") < most * F.col("source_size") * (1 - 1e-12)) & (F.col("source_size") > 0)
    state = goals.withColumns({"multiplier": F.lit(0.0), "low": F.lit(-1e5), "high": F.lit(1e5), "off": F.when(free, F.lit(1.0)).otherwise(0.0)})
    state = cut(state)
    for _ in range(MAX_ROUNDS):
        if state.where(F.col("off") > TOLERANCE).isEmpty():
            break
        words, rate, pull = F.col("n") * F.col("size").cast("double"), _rate(most), F.col("size") / F.col("mean")
        slope = words * pull * rate * (1 - rate / most)
        sums = counts.join(state, "source_key").groupBy("source_key").agg(F.sum(words * rate).alias("now"), F.sum(slope).alias("slope"))
        new = state.join(sums, "source_key")
        gap = F.col("now") - F.col("target")
        low, high = F.when(gap < 0, F.col("multiplier")).otherwise(F.col("low")), F.when(gap > 0, F.col("multiplier")).otherwise(F.col("high"))
        step = F.col("multiplier") - gap / F.col("slope")
        middle = F.sinh((F.asinh(low) + F.asinh(high)) / 2)
        inside = (F.col("slope") > 0) & (step > low) & (step < high)
        off = F.when(F.col("off") == 0, 0.0).otherwise(F.abs(gap) / F.greatest(F.col("target"), F.lit(1.0)))
        new = new.select(
            "source_key", "source_size", "target", "mean", F.when(off <= TOLERANCE, F.col("multiplier")).when(inside, step).otherwise(middle).alias("multiplier"),
            low.alias("low"), high.alias("high"), off.alias("off"),
        )
        old, state = state, cut(new)
        drop(old)
    return state


def classes(one: DataFrame, most: int = MOST, **how) -> DataFrame:
    """(source_key, size, source_size, target, base, u_limit, row_limit) from :func:`sized` rows, written once.

    Documents of a class get ``base`` copies, and one more where (u, row) is not above the two limits."""
    counts = cut(one.groupBy("source_key", "size").agg(F.count("*").alias("n")))
    goals = solve(counts, targets(counts, most=most, **how), most)
    rated = counts.join(goals, "source_key").withColumn("expected", F.col("n") * _rate(most))
    down = Window.partitionBy("source_key").orderBy(F.col("size").desc())
    upto = F.sum("expected").over(down.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    before = F.coalesce(F.sum("expected").over(down.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    given = F.floor(upto + 0.5) - F.floor(before + 0.5)
    given = F.when(F.col("size") == 0, F.col("n")).otherwise(F.least(F.greatest(given, F.lit(0)), most * F.col("n")))
    now = cut(rated.select("source_key", "size", "n", "source_size", "target", given.cast("long").alias("copies")))
    for _ in range(2):
        miss = now.groupBy("source_key").agg((F.first("target") - F.sum(F.col("copies") * F.col("size"))).alias("miss"))
        met = now.join(miss, "source_key")
        move = F.least(F.greatest(F.round(F.col("miss") / F.col("size")).cast("long"), -F.col("copies")), most * F.col("n") - F.col("copies"))
        met = met.withColumn("move", F.when(F.col("size") > 0, move).otherwise(0))
        cost = F.struct(F.abs(F.col("miss") - F.col("move") * F.col("size")).alias("rest"), F.abs("move").alias("moved"), F.col("size").alias("at"), F.col("move"))
        best = met.groupBy("source_key").agg(F.min(cost).alias("best"))
        new = now.join(best, "source_key").withColumn("copies", F.col("copies") + F.when(F.col("size") == F.col("best.at"), F.col("best.move")).otherwise(0)).drop("best")
        old, now = now, cut(new)
        drop(old)
    dealt = now.withColumn("base", F.expr("copies div n")).withColumn("extra", F.col("copies") - F.col("base") * F.col("n"))
    limits = _limits(one, dealt.where("extra > 0").select("source_key", "size", "n", "extra"))
    out = cut(dealt.join(limits, ["source_key", "size"], "left").select("source_key", "size", "source_size", "target", "base", "u_limit", "row_limit"))
    drop(goals, now, counts)
    return out


def _limits(one: DataFrame, odd: DataFrame) -> DataFrame:
    """(source_key, size, u_limit, row_limit) of the ``extra``-th row of each class in the order of (u, row).

    A class is cut into slices by u and the right one found by counts; in it, rows of one u are counted before
    anything is sorted. Rows of one u that get the extra copy in part are counted by task, and the rows of one task alone are
    numbered: no step sorts the rows of a class, however often one row repeats."""
    by = ["source_key", "size"]
    slices = F.greatest(F.lit(1.0), F.ceil(F.col("n") / SLICE)).cast("double")
    cell = F.floor(F.col("u") / SPAN * F.col("slices"))
    placed = one.select(*by, "u", "row").join(_small(odd.select(*by, "extra", slices.alias("slices"))), by).withColumn("cell", cell)

    def nth(counted: DataFrame, along: str, wanted: str) -> DataFrame:
        """The entry of each class in which the ``wanted``-th row lies, and which row of the entry it is."""
        row = Window.partitionBy(*by).orderBy(along).rowsBetween(Window.unboundedPreceding, Window.currentRow)
        at = counted.withColumn("upto", F.sum("many").over(row)).where(f"upto >= {wanted} and upto - many < {wanted}")
        return at.select(*by, along, "many", (F.col(wanted) - F.col("upto") + F.col("many")).alias("nth"))

    per = nth(placed.groupBy(*by, "cell").agg(F.count("*").alias("many"), F.first("extra").alias("extra")), "cell", "extra")
    inside = placed.select(*by, "u", "cell").join(_small(per.select(*by, "cell", "nth")), [*by, "cell"])
    at_u = cut(nth(inside.groupBy(*by, "u").agg(F.count("*").alias("many"), F.first("nth").alias("wanted")), "u", "wanted").withColumnRenamed("u", "u_limit"))
    whole = at_u.where("nth = many").select(*by, "u_limit", F.lit((1 << 63) - 1).alias("row_limit"))
    part = at_u.where("nth < many")
    if part.isEmpty():
        return whole
    task = F.shiftright("row", 33)  # how monotonically_increasing_id is made up
    same = one.select(*by, F.col("u").alias("u_limit"), "row").join(_small(part.select(*by, "u_limit", F.col("nth").alias("wanted"))), [*by, "u_limit"])
    counted = same.groupBy(*by, task.alias("task")).agg(F.count("*").alias("many"), F.first("wanted").alias("wanted"))
    per = nth(counted, "task", "wanted").select(*by, F.col("task").alias("_task"), "nth")
    turn = F.row_number().over(Window.partitionBy(*by).orderBy("row"))
    last = same.join(_small(per), by).where(task == F.col("_task")).withColumn("turn", turn).where("turn = nth")
    return whole.unionByName(last.select(*by, "u_limit", F.col("row").alias("row_limit")))


def _small(df: DataFrame) -> DataFrame:
    """``df`` with a broadcast hint if its counted rows allow one."""
    return F.broadcast(df) if df.limit(BROADCAST_CLASSES + 1).count() <= BROADCAST_CLASSES else df


def _copies() -> Column:
    more = (F.col("u") < F.col("u_limit")) | ((F.col("u") == F.col("u_limit")) & (F.col("row") <= F.col("row_limit")))
    return F.col("base") + F.when(more, 1).otherwise(0)


def mix(docs: DataFrame, **how) -> DataFrame:
    """(doc_id, size, source_size, target, taken, copies) of every row of ``docs``."""
    one = cut(sized(docs))
    out = one.join(_small(classes(one, **how)), ["source_key", "size"]).withColumn("copies", _copies().cast("long"))
    return out.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies")


def take(docs: DataFrame, **how) -> DataFrame:
    """The rows of ``docs``, each as often as the mix takes it. Texts are written once beside their sizes, and not shuffled
    while the classes fit a broadcast."""
    one = cut(sized(docs, whole=True))
    met = one.join(_small(classes(one, **how)), ["source_key", "size"]).withColumn("copies", _copies().cast("int")).where("copies > 0")
    return met.select("doc", F.explode(F.sequence(F.lit(1), F.col("copies")))).select("doc.*")
