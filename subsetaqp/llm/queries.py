"""One thin query for each operator over its whole table, and the SQL that says the same where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import table


def op1_topk_va_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import topk_va

    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return topk_va.search(vectors, vectors.where("vec_id % 50 = 0"), k=5)


def op2_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import html_wrappers

    return html_wrappers.main_text(table(spark, sf_dir, "pages"), ["page_id", "url"])


def op3_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import ngram_join

    return ngram_join.join(table(spark, sf_dir, "documents"))


def op4_sentencepiece_dropout(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subsetaqp import _tokenizer_assets

    from . import sp_dropout

    return sp_dropout.encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"), ["doc_id"], seed=2024)


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import warc

    return warc.round_trip(table(spark, sf_dir, "pages"))


def op6_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subsetaqp import _tokenizer_assets

    from . import token_ids

    return token_ids.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op7_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import pii

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pii.pseudonymise(docs, "a key of the user's own")


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import toxicity

    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")), ["doc_id"])
    return scored.withColumn("toxic", F.col("p_toxic") >= 0.5)


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subsetaqp import _tokenizer_assets

    from . import langid

    docs = table(spark, sf_dir, "documents")
    found = langid.identify(docs, langid.train(docs, _tokenizer_assets.path("piece_bpe_32k.model")), ["doc_id"])
    return found.select("doc_id", langid.held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import decontam

    return decontam.scan(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), ["doc_id"])


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: v for k, v in globals().items() if k.startswith("op") and k[2].isdigit() or k == "pipeline"}


OP5_SQL = """
with p as (select page_id, coalesce(html, '') as h from pages),
q as (select page_id, strlen(h) as n, sha1(h) as d from p),
m as (select d, max(page_id) as top from q where n >= 1000 group by d)
select q.page_id, q.n::bigint as payload_bytes, q.d as payload_digest,
  case when q.n >= 1000 and q.page_id < m.top then 'revisit' else 'response' end as record_type,
  case when q.n >= 1000 and q.page_id < m.top then m.top end as refers_to
from q left join m on q.d = m.d
"""

OP1_SQL = """
with e as (
  select vec_id, [floor(256 * x::double) for x in embedding] as v from embeddings
  where vec_id is not null and len(embedding) > 0 and len([x for x in embedding if x is null or not isfinite(x)]) = 0),
s as (
  select q.vec_id as query_id, e.vec_id, list_inner_product(q.v, e.v)::bigint as score
  from (select vec_id, min(v) as v from e where vec_id % 50 = 0 group by vec_id) q join e on q.vec_id <> e.vec_id and len(q.v) = len(e.v)),
r as (select query_id, vec_id, score, row_number() over (partition by query_id order by score desc, vec_id) as k from s)
select query_id, k::integer as rank, vec_id, score from r where k <= 5
"""

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP3_SQL = rf"""
with recursive d as (select doc_id, [x for x in regexp_split_to_array({_LOWER}, '[\x20\x09-\x0D]+') if x <> ''] as w from documents),
g as (select doc_id, array_to_string(w[i:i + 4], ' ') as s from d, lateral (select unnest(range(1, greatest(len(w) - 4, 1) + 1)) as i) where len(w) > 0),
s as materialized (select distinct doc_id, hash(s) as s from g),
n as materialized (select doc_id, count(*) as n from s group by doc_id),
p as (select a.doc_id as a, b.doc_id as b, count(*) as k from s a join s b on a.s = b.s and a.doc_id < b.doc_id group by all),
e as materialized (select a, b from p join n x on a = x.doc_id join n y on b = y.doc_id where 100 * k >= 80 * (x.n + y.n - k)),
r as (select doc_id as v, doc_id as c from documents union select case when v = a then b else a end, c from r join e on v = a or v = b where c < case when v = a then b else a end)
select d.doc_id, coalesce(n.n, 0) as n_shingles, m.c as component_id from d left join n on d.doc_id = n.doc_id join (select v, min(c) as c from r group by v) m on d.doc_id = m.v
"""

_WORDS = rf"[x for x in regexp_split_to_array({_LOWER}, '[\x00-\x2F\x3A-\x60\x7B-\x7F]+') if x <> '']"
OP10_SQL = f"""
with d as materialized (select doc_id, {_WORDS} as w from documents),
b as (select item_id::varchar as item_id, {_WORDS} as w from benchmark),
bw as materialized (select distinct item_id, m, array_to_string(w[i:i + m - 1], ' ') as s from (select item_id, w, least(10, len(w)) as m, unnest(range(1, len(w) - least(10, len(w)) + 2)) as i from b where len(w) > 0)),
m as (select distinct m from bw),
dw as (select doc_id, m, i, array_to_string(w[i:i + m - 1], ' ') as s from (select doc_id, w, m, unnest(range(1, len(w) - m + 2)) as i from d, m where len(w) >= m)),
h as materialized (select doc_id, i, dw.m, item_id from dw join bw on dw.s = bw.s and dw.m = bw.m),
p as (select doc_id, count(distinct k) as n_hit from (select doc_id, unnest(range(i, i + m)) as k from h) group by doc_id),
t as (select doc_id, count(distinct item_id) as n_items, string_agg(distinct item_id, ',' order by item_id) as items from h group by doc_id)
select d.doc_id, len(w) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, sha256(coalesce(items, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join p on d.doc_id = p.doc_id left join t on d.doc_id = t.doc_id
"""

SQL = {"op3_ngram_jaccard_join": OP3_SQL, "op10_decontamination": OP10_SQL, "op1_topk_va_file": OP1_SQL, "op5_warc": OP5_SQL}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
