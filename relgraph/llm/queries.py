"""Queries of the ten operators, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import table
from . import ann, chat, dedup, langid, licenses, mixing, packing, quality_crf, quality_rules, urls


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents", "doc_id", "text")


def _remainder(doc_id: str, by: int):
    return F.crc32(F.col(doc_id).cast("long").cast("string").cast("binary")) % by


def learnable_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels that the quality classifier may learn from."""
    return table(spark, sf_dir, "labels", "doc_id", "quality").where(_remainder("doc_id", 3) != 1)


def op1_chat_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.rotate(table(spark, sf_dir, "conversations"))


def op2_quality_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _docs(spark, sf_dir)
    field = quality_crf.fit(docs, learnable_labels(spark, sf_dir))
    out = quality_crf.score(docs, field)
    held = F.coalesce(_remainder("doc_id", 3) == 1, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    learnt = langid.prototypes(docs.where(_remainder("doc_id", 5) != 0))
    held = F.coalesce(_remainder("doc_id", 5) == 0, F.lit(False))
    return langid.predict(docs, learnt).select("doc_id", held.alias("held_out"), "lang_pred", "score")


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents", "doc_id", "text", "source"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    rated = quality_rules.rate(_docs(spark, sf_dir))
    return rated.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op6_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(_docs(spark, sf_dir))


def op7_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings", "vec_id", "embedding"))


def op8_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A page's address ends in the number of its document, which carries the label: toxic ones are bad."""
    pages = table(spark, sf_dir, "pages", "page_id", "url")
    toxic = table(spark, sf_dir, "labels", "doc_id", "toxic").where("toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    known = pages.select("url", F.expr("try_cast(regexp_extract(url, '://[^/?#]*/[a-z]+/([0-9]+)', 1) as long)").alias("doc_id"))
    labelled = known.join(toxic, "doc_id").select("url", (F.col("toxic") == 1).alias("bad"))
    return urls.judge(pages, labelled)


def op9_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup.near_duplicates(_docs(spark, sf_dir))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_docs(spark, sf_dir))


QUERIES = {
    f.__name__: f
    for f in (
        op1_chat_rotation, op2_quality_crf, op3_language, op4_mixing, op5_quality_rules,
        op6_licenses, op7_nearest, op8_url_rules, op9_near_duplicates, op10_packing,
    )
}

_CHAT = f"""
with each as (
  select distinct conv_id, coalesce(cast(floor(turn / {chat.PART}.0) as bigint), -1) as part, turn, replace(role, '<|', '<\\|') as role, replace(coalesce(text, ''), '<|', '<\\|') as text
  from conversations),
one as (select *, cast((row_number() over (partition by conv_id, part order by turn nulls first, role nulls first, text) - 1) // {chat.PART} as bigint) as slice from each),
speakers as (select distinct conv_id, role as speaker from one where role is distinct from 'system'),
piece as (
  select o.*, s.speaker, o.role is not distinct from s.speaker as mine,
    case when mine then '<|assistant|>' when o.role = 'system' then '<|system|>' when o.role is null then '<|user|>' else '<|user name=' || o.role || '|>' end || chr(10) as head,
    o.text || '<|end|>' || chr(10) as body
  from one o join speakers s on o.conv_id is not distinct from s.conv_id)
select conv_id, part, slice, speaker, count(*) as n_turns, cast(sum(case when mine then 1 else 0 end) as bigint) as n_trained,
  string_agg(head || body, '' order by turn nulls first, role nulls first, text) as text,
  string_agg('0:' || length(head) || ',' || case when mine then '1:' else '0:' end || length(body), ',' order by turn nulls first, role nulls first, text) as mask
from piece group by conv_id, part, slice, speaker
"""

_AZ = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"
_WORDS = r"'[^\x20\x09-\x0D]+'"


def _rules_sql() -> str:
    """Base counts, and the characters that repeated windows and lines cover."""
    ctes = [
        f"d as (select doc_id, coalesce(text, '') as text, regexp_extract_all(coalesce(text, ''), {_WORDS}) as ws from documents)",
        "w as materialized (select doc_id, unnest(range(1, len(ws) + 1)) as pos, unnest(ws) as word from d)",
        "lines as (select doc_id, unnest(range(1, len(string_split(text, chr(10))) + 1)) as line_no, unnest(string_split(text, chr(10))) as line from d)",
        f"again as (select doc_id, line from (select *, row_number() over (partition by doc_id, line order by line_no) as r from lines where regexp_matches(line, {_WORDS})) where r > 1)",
        f"dl as (select doc_id, count(*) as n, sum(len(array_to_string(regexp_extract_all(line, {_WORDS}), ''))) as chars from again group by 1)",
    ]
    for n in (3, *quality_rules.MAX_COVERED):
        ctes += [
            f"g{n} as (select d.doc_id, i as pos, array_to_string(ws[i:i + {n - 1}], ' ') as g from d, unnest(range(1, greatest(1, len(ws) - {n - 2}))) t(i))",
            f"h{n} as (select doc_id, pos from (select *, count(*) over (partition by doc_id, g) as c from g{n}) where c > 1)",
            f"c{n} as (select x.doc_id, count(*) as n, sum(len(w.word)) as chars from (select distinct doc_id, pos + k as pos from h{n}, range({n}) t(k)) x join w on w.doc_id = x.doc_id and w.pos = x.pos group by 1)",
        ]
    fine = " and ".join([f"coalesce(dl.chars, 0) <= {quality_rules.MAX_LINES} * word_chars", *(f"coalesce(c{n}.chars, 0) <= {most} * word_chars" for n, most in quality_rules.MAX_COVERED.items())])
    joins = " ".join(f"left join c{n} on c{n}.doc_id = b.doc_id" for n in (3, *quality_rules.MAX_COVERED))
    failed = f"(n_words < {quality_rules.MIN_WORDS} or 100 * coalesce(c3.n, 0) > {quality_rules.MAX_REPEAT_PERCENT} * n_words)"
    return (
        f"with {', '.join(ctes)}, b as (select doc_id, cast(len(ws) as bigint) as n_words, cast(len(array_to_string(ws, '')) as bigint) as word_chars, "
        "cast(len(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) as bigint) as n_symbols from d) "
        f"select b.doc_id, n_words, word_chars, n_symbols, coalesce(dl.n, 0) as n_dup_lines, coalesce(c3.n, 0) as n_repeat_words, {failed} as base_failed, "
        f"not {failed} and {fine} as kept from b left join dl on dl.doc_id = b.doc_id {joins}"
    )


_NEAR = f"""
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), {_AZ}), {_WORDS}) as ws from documents),
s as materialized (select distinct doc_id, case when len(ws) < 5 then array_to_string(ws, ' ') else array_to_string(ws[i:i + 4], ' ') end as g
  from w, unnest(range(1, greatest(2, len(ws) - 3))) t(i) where len(ws) > 0),
n as materialized (select doc_id, count(*) as n from s group by 1),
p as (select a.doc_id as a, b.doc_id as b, count(*) as i from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
l as materialized (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * i >= 75 * (x.n + y.n - i)),
r as (select doc_id, doc_id as c from documents union select m.b, r.c from r join (select a, b from l union all select b, a from l) m on m.a = r.doc_id)
select r.doc_id, coalesce(max(n.n), 0) as n_shingles, min(c) as component_id, r.doc_id = min(c) as kept from r left join n on n.doc_id = r.doc_id group by r.doc_id
"""


def _urls_sql() -> str:
    host, path = f"translate(regexp_extract(coalesce(url, ''), '://([^/?#]*)', 1), {_AZ})", "regexp_extract(coalesce(url, ''), '://[^/?#]*([^?#]*)', 1)"
    order = sorted(urls.RULES, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2]))
    case = lambda out: "case " + " ".join(f"when (host = '{h}' or ends_with(host, '.{h}')) and starts_with(path, '{p}') then '{h + p if out else kind}'" for kind, h, p in order) + " end"
    tokens = (
        "list_distinct(list_concat(['s:' || regexp_extract(url, '^([A-Za-z]+)://', 1)], list_transform(string_split(host, '.'), lambda x: 'h:' || x), "
        r"list_transform(list_filter(string_split_regex(lower(path), '[^\p{L}]+'), lambda x: x <> ''), lambda x: 'p:' || x), list_transform(regexp_extract_all(url, '[?&]([^=&#]+)=', 1), lambda x: 'q:' || x)))"
    )
    return (
        f"with u as (select page_id, url, {host} as host, {path} as path from pages), "
        f"t as materialized (select *, row_number() over () as row, case when contains(coalesce(url, ''), '://') then {tokens} else [] end as tokens from u), "
        "lab as (select doc_id, max(toxic) as toxic from labels where toxic is not null group by 1), "
        r"known as materialized (select t.row, tokens, lab.toxic = 1 as bad from t join lab on lab.doc_id = try_cast(nullif(regexp_extract(url, '://[^/?#]*/[a-z]+/([0-9]+)', 1), '') as bigint)), "
        f"lim as (select count(*) as n, greatest({urls.MIN_SUPPORT}, {urls.MIN_COUNT}.0 / greatest(count(*), 1)) as least from known), "
        # every set of tokens of a labelled URL, of any length
        "each as (select tokens, bad, unnest(range(1, cast(pow(2, len(tokens)) as bigint))) as m from known), "
        "sets as (select list_sort(list_filter(tokens, lambda x, i: (m >> (i - 1)) & 1 = 1)) as s, count(*) as c, sum(case when bad then 1 else 0 end) as bad from each group by 1), "
        f"ok as materialized (select s from sets, lim where sets.bad >= least * lim.n * (1 - 1e-12) and sets.bad >= {urls.MIN_CONFIDENCE} * c and least <= 1), "
        f"mined as materialized (select s from ok where len(s) <= {urls.PLAIN_TOKENS} or not exists (select 1 from ok o where len(o.s) < len(ok.s) and list_has_all(ok.s, o.s))), "
        "hit as (select t.row, min(array_to_string(s, '+')) as mined from t join mined on list_has_all(t.tokens, s) group by 1) "
        f"select page_id, host, path, {case(True)} as rule, coalesce({case(False)}, case when mined is not null then 'block' else 'allow' end) as verdict, mined from t left join hit using (row)"
    )


ORACLES: dict[str, str] = {"op1_chat_rotation": _CHAT, "op5_quality_rules": _rules_sql(), "op8_url_rules": _urls_sql(), "op9_near_duplicates": _NEAR}
