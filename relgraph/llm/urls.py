"""URL filter: fixed host and path rules, and rules mined from labels. DataFrame operations only.

Fixed rules fit a host with its subdomains and a start of the path; the longest decides. For all other URLs the
verdict comes from association rules: FP-growth mines combinations of URL tokens from URLs with a known
label, and a rule "these tokens mean bad" is kept if its support and confidence reach the limits. Rules of any
length count; one of three or more tokens goes only if some of its tokens are a rule already, which
fits wherever it does, so no verdict changes. Rules match by
an inverted index: (token, rule) rows are joined with the tokens of all URLs, and a rule fits where
all its tokens are met.

Defined cases: a null URL, or one without "://", has an empty host and path, fits no fixed rule and
has no tokens, so it is allowed; rows that repeat a page_id are judged one by one; without labels, or
if no combination reaches the limits, nothing is mined and the method allows; of several rules that fit, the first by name is
named; very long URLs are judged whole; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.storage import cut

MIN_SUPPORT = 0.002
MIN_COUNT = 20
MIN_CONFIDENCE = 0.5
#: Rules of so many tokens stay even if a shorter rule implies them.
PLAIN_TOKENS = 2
#: Rules that may be broadcast; beyond it they are joined by shuffle.
BROADCAST_RULES = 100_000
BAD = "=bad"
#: Fixed values: (verdict, host, path).
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)


def host_of(url: Column) -> Column:
    found = F.coalesce(F.regexp_extract(url, "://([^/?#]*)", 1), F.lit(""))
    return F.translate(found, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, "://[^/?#]*([^?#]*)", 1), F.lit(""))


def tokens_of(url: Column) -> Column:
    """Distinct tokens: scheme, host labels, path words without digits, and query keys, each marked by its kind."""
    host = F.transform(F.split(host_of(url), r"\."), lambda x: F.concat(F.lit("h:"), x))
    path = F.transform(F.filter(F.split(F.lower(path_of(url)), r"[^\p{L}]+"), lambda x: x != ""), lambda x: F.concat(F.lit("p:"), x))
    query = F.transform(F.regexp_extract_all(F.coalesce(url, F.lit("")), F.lit("[?&]([^=&#]+)="), F.lit(1)), lambda x: F.concat(F.lit("q:"), x))
    scheme = F.array(F.concat(F.lit("s:"), F.regexp_extract(url, "^([A-Za-z]+)://", 1)))
    all_of = F.array_distinct(F.concat(scheme, host, path, query))
    return F.when(F.coalesce(F.instr(url, "://"), F.lit(0)) > 0, all_of).otherwise(F.array().cast("array<string>"))


def fixed_rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """Name and verdict of the longest rule that fits, else null."""
    name = verdict = None
    for kind, h, p in sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        name = F.when(fits, h + p) if name is None else name.when(fits, h + p)
        verdict = F.when(fits, kind) if verdict is None else verdict.when(fits, kind)
    return (F.lit(None).cast("string"), F.lit(None).cast("string")) if name is None else (name, verdict)


def mine(labelled: DataFrame, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, min_count: int = MIN_COUNT) -> DataFrame:
    """(rule, tokens, support, confidence) from ``labelled`` (url, bad): tokens that together make bad likely enough."""
    items = labelled.where("url is not null and bad is not null").select(F.when(F.col("bad"), F.array_append(tokens_of(F.col("url")), F.lit(BAD))).otherwise(tokens_of(F.col("url"))).alias("items"))
    n = items.count()
    least = max(min_support, min_count / max(n, 1))
    if least > 1:
        return items.sparkSession.createDataFrame([], "rule string, tokens array<string>, support double, confidence double")
    # only tokens that reach the support together with the label can be part of a rule
    bad = items.where(F.array_contains("items", BAD)).select(F.explode("items").alias("token")).groupBy("token").count()
    # at most 1 / least * tokens a URL, however many URLs there are
    useful = sorted(r.token for r in bad.where(F.col("count") >= least * n).select("token").collect())
    items = items.select(F.array_intersect("items", F.lit(useful) if useful else F.array().cast("array<string>")).alias("items")).where(F.size("items") > 0)
    held = items.count()
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, least * n / max(held, 1) * (1 - 1e-12)), minConfidence=min_confidence).fit(items)
    rules = model.associationRules.where(F.element_at("consequent", 1) == BAD)
    tokens = F.sort_array("antecedent")
    rules = rules.select(F.array_join(tokens, "+").alias("rule"), tokens.alias("tokens"), (F.col("support") * held / n).alias("support"), "confidence")
    longest = rules.agg(F.max(F.size("tokens"))).first()[0] or 0
    if longest <= PLAIN_TOKENS:
        return rules
    sets = model.freqItemsets.where(F.array_contains("items", BAD)).select(F.sort_array(F.array_remove("items", BAD)).alias("tokens"))
    return _unimplied(cut(rules), cut(sets), longest)


def _unimplied(rules: DataFrame, sets: DataFrame, longest: int) -> DataFrame:
    """``rules`` without those of more than ``PLAIN_TOKENS`` tokens that hold a shorter rule.

    ``sets`` has all token sets that are frequent with the label, so each set between a rule and a longer one: by
    length, a set holds a rule if it is one or a set of one token less holds one."""
    holds = rules.where(F.size("tokens") == 1).select("tokens")
    kept = rules.where(F.size("tokens") <= PLAIN_TOKENS)
    for length in range(2, longest + 1):
        own = rules.where(F.size("tokens") == length)
        less = sets.where(F.size("tokens") == length).select("tokens", F.explode("tokens").alias("token")).select("tokens", F.array_remove("tokens", F.col("token")).alias("part"))
        implied = cut(less.join(holds.withColumnRenamed("tokens", "part"), "part", "left_semi").select("tokens").distinct())
        if length > PLAIN_TOKENS:
            kept = kept.unionByName(own.join(implied, "tokens", "left_anti").select(rules.columns))
        holds = implied.unionByName(own.select("tokens")).distinct()
    return kept


def match(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """(row, mined): the rows of ``urls`` (row, url) that a mined rule fits, with the first such rule by name."""
    index = rules.select("rule", F.size("tokens").alias("n"), F.explode("tokens").alias("token"))
    if rules.limit(BROADCAST_RULES + 1).count() <= BROADCAST_RULES:
        index = F.broadcast(index)
    met = urls.select("row", F.explode(tokens_of(F.col("url"))).alias("token")).join(index, "token")
    full = met.groupBy("row", "rule").agg(F.count("*").alias("met"), F.first("n").alias("n")).where("met = n")
    return full.groupBy("row").agg(F.min("rule").alias("mined"))


def judge(pages: DataFrame, labelled: DataFrame, rules=RULES, **limits) -> DataFrame:
    """(page_id, host, path, rule, verdict, mined) of every row of ``pages``."""
    # numbers of rows are written once, since they are read twice
    rows = cut(pages.select(F.monotonically_increasing_id().alias("row"), F.col("page_id").cast("long"), F.col("url").cast("string")))
    mined = mine(labelled, **limits)
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    name, verdict = fixed_rule(F.col("host"), F.col("path"), rules)
    out = rows.withColumns({"host": host, "path": path}).join(match(rows, mined), "row", "left")
    method = F.when(F.col("mined").isNotNull(), "block").otherwise("allow")
    return out.select("page_id", "host", "path", name.alias("rule"), F.coalesce(verdict, method).alias("verdict"), "mined")
