"""Queries of the ten operators over their whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.llm import language, line_dedup, ngram_join, packing, quality, secrets, sentencepiece, sharding, token_store, topk
from placegraph.llm.tables import table
from placegraph.session import Scratch

SHARDS = [f"shard-{i:02d}" for i in range(40)]


def tokenizer_path(name: str) -> str:
    """A file of the public tokenizers."""
    from placegraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0, k=10, scale=1024)


def op2_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.stored_digests(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"), "byte", end_id=0)


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.placed(table(spark, sf_dir, "documents").select("doc_id"), "doc_id", SHARDS)


def op4_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.ngram_jaccard_classes(table(spark, sf_dir, "documents"), 5, 75)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    fold = F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")) % 5
    model = language.trained(docs, fold != 0)
    return language.predicted(docs, model, "doc_id").select("doc_id", F.coalesce(fold == 0, F.lit(False)).alias("held_out"), "lang_pred", "score")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = line_dedup.without_repeated_lines(docs, threshold=2, min_chars=20, drop_emptied=False, scaled=True)
    return out.select("doc_id", F.length("text").cast("long").alias("n_chars"), F.md5("text").alias("text_md5"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"), "word", end_id=1)


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.secret_spans(table(spark, sf_dir, "documents"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judged(table(spark, sf_dir, "documents"), Scratch(spark)).drop("row")


def op10_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece.round_trip(table(spark, sf_dir, "documents"), tokenizer_path("piece_bpe_32k.model"))


QUERIES = {f.__name__: f for f in (op1_topk_search, op2_token_store, op3_sharding, op4_ngram_join, op5_language_id, op6_line_dedup, op7_packing, op8_secret_scan, op9_quality_rules, op10_sentencepiece)}

_OP1 = """
with v as materialized (
  select row_number() over () as r, vec_id, list_transform(embedding, lambda x: floor(1024 * x::double)) as e from embeddings
  where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
scored as (
  select q.r as q, q.vec_id as query_id, c.vec_id as vec_id, cast(list_dot_product(q.e, c.e) as bigint) as score
  from v q join v c on q.vec_id % 100 = 0 and c.r <> q.r),
ranked as (select *, row_number() over (partition by q order by score desc, vec_id) as k from scored)
select query_id, cast(k as integer) as rank, vec_id, score from ranked where k <= 10
"""

_H = "cast(concat('0x', substr(md5({}), 1, 8)) as bigint)"
_OP3 = f"""
with recursive shard as (
  select i, {_H.format("concat(name, ':offset')")} % {sharding.SIZE} as o, {_H.format("concat(name, ':skip')")} % {sharding.SIZE - 1} + 1 as k
  from (select range as i, 'shard-' || lpad(range::varchar, 2, '0') as name from range({len(SHARDS)}))),
prefs as materialized (select i, j, (o + j * k) % {sharding.SIZE} as slot from shard, (select range as j from range({sharding.SIZE}))),
claims(slot, step) using key (slot) as (
  select slot, 0::bigint from prefs where i = 0 and j = 0
  union
  select p.slot, n.step from (select max(step) + 1 as step from claims) n, lateral (
    select min_by(q.slot, q.j) as slot from prefs q where q.i = n.step % {len(SHARDS)} and q.slot not in (select slot from recurring.claims)) p
  where n.step < {sharding.SIZE} and p.slot is not null)
select d.doc_id, cast(c.slot as integer) as slot, cast(c.step % {len(SHARDS)} as integer) as shard
from documents d join claims c on c.slot = {_H.format("coalesce(d.doc_id::varchar, '')")} % {sharding.SIZE}
"""

_SPLIT = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"
_OP4 = f"""
with recursive w as (select doc_id, {_SPLIT.format("translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} as w from documents),
s as (
  select distinct doc_id, unnest(case when len(w) >= 5 then list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) else [array_to_string(w, ' ')] end) as g
  from w where len(w) > 0),
n as materialized (select doc_id, count(*) as n from s group by doc_id),
x as materialized (select a.doc_id as a, b.doc_id as b, count(*) as c from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
l as materialized (
  select x.a, x.b from x join n p on p.doc_id = x.a join n q on q.doc_id = x.b where 100 * x.c >= 75 * (p.n + q.n - x.c)),
e as materialized (select a, b from l union select b, a from l),
r(doc_id, reach) as (
  select doc_id, doc_id from documents union select r.doc_id, e.b from r join e on e.a = r.reach)
select d.doc_id, cast(coalesce(n.n, 0) as bigint) as n_shingles, m.component_id
from documents d left join n using (doc_id) join (select doc_id, min(reach) as component_id from r group by doc_id) m using (doc_id)
"""

_BUCKET = "case when v < 32 then v else 16 * (length(bin(v)) - 4) + (v >> (length(bin(v)) - 5)::int) - 16 end"
_FLOOR = "case when {0} < 32 then {0} else ({0} % 16 + 16) << ({0} // 16 - 1)::int end"


def _quartiles(keys: str) -> str:
    by = f"{keys}, " if keys else ""
    fences = ", ".join(
        f"max(case when measure = '{m}' then q3 + {quality.SPREAD} * (q3 - q1) + {slack} end) as hi_{m}" + (f", max(case when measure = '{m}' then q1 - {quality.SPREAD} * (q3 - q1) - {slack} end) as lo_{m}" if below else "")
        for m, below, slack in quality.MEASURES
    )
    return f"""
  select {by}max(total) as docs, {fences} from (
    select {by}measure, total, {_FLOOR.format("b1")} as q1, {_FLOOR.format("b3")} as q3 from (
      select {by}measure, max(total) as total, min(case when 100 * upto >= 25 * total then bucket end) as b1, min(case when 100 * upto >= 75 * total then bucket end) as b3
      from (select *, sum(n) over (partition by {by}measure order by bucket) as upto, sum(n) over (partition by {by}measure) as total
            from (select {by}measure, bucket, sum(n) as n from sketch group by {by}measure, bucket))
      group by {by}measure))
  {"group by " + keys if keys else ""}"""


_PICK = lambda c: f"case when o.docs >= {quality.MIN_GROUP} then o.{c} when g.docs >= {quality.MIN_GROUP} then g.{c} else a.{c} end"
_OUTSIDE = " or ".join(f"{m} > {_PICK('hi_' + m)}" + (f" or {m} < {_PICK('lo_' + m)}" if below else "") for m, below, _ in quality.MEASURES)
_OP9 = f"""
with w as materialized (
  select row_number() over () as r, doc_id, lang, source, coalesce(text, '') as t, {_SPLIT.format("coalesce(text, '')")} as w,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: len({_SPLIT.format("x")}) > 0) as l from documents),
g as (select r, unnest(range(1, len(w) - 3)) as i, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) as g from w where len(w) >= 5),
twice as (select r, i from (select r, i, count(*) over (partition by r, g) as c from g) where c > 1),
rep as (select r, count(distinct p) as n from (select r, unnest(range(i, i + 5)) as p from twice) group by r),
c as materialized (
  select w.r, doc_id, lang, source, len(w)::bigint as n_words, length(array_to_string(w, ''))::bigint as word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::bigint as n_symbols, (len(l) - len(list_distinct(l)))::bigint as n_dup_lines,
    coalesce(rep.n, 0)::bigint as n_repeat_words, len(l)::bigint as n_lines from w left join rep using (r)),
m as materialized (
  select *, (n_words < 10 or 100 * n_repeat_words > 20 * n_words) as base_failed,
    case when n_words > 0 then 100 * word_chars // n_words else 0 end as mean_chars, case when n_words > 0 then 1000 * n_symbols // n_words else 0 end as symbol_rate,
    case when n_lines > 0 then 1000 * n_dup_lines // n_lines else 0 end as dup_line_rate, case when n_words > 0 then 1000 * n_repeat_words // n_words else 0 end as repeat_rate from c),
sketch as materialized (
  select lang, source, measure, {_BUCKET} as bucket, count(*) as n from (
    select lang, source, unnest(['mean_chars', 'symbol_rate', 'dup_line_rate', 'repeat_rate']) as measure, unnest([mean_chars, symbol_rate, dup_line_rate, repeat_rate]) as v from m where not base_failed)
  group by all),
o as ({_quartiles("lang, source")}), g2 as ({_quartiles("lang")}), a as ({_quartiles("")})
select m.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and not coalesce({_OUTSIDE}, false) as kept
from m left join o on m.lang is not distinct from o.lang and m.source is not distinct from o.source left join g2 g on m.lang is not distinct from g.lang left join a on true
"""

ORACLES = {"op1_topk_search": _OP1, "op3_sharding": _OP3, "op4_ngram_join": _OP4, "op9_quality_rules": _OP9}
