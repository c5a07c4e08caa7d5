"""The operator queries over the given tables, with DuckDB SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import functions as F

from latticegraph.llm import decontam, html_blocks, langid, license_scan, minhash, pii, piece_sampler, quality_knn, token_files, topk
from latticegraph.llm.common import table


def op1_decontaminate(spark, sf_dir):
    """Hits of benchmark windows in every document."""
    found = decontam.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.drop("word_spans")


OP1_SQL = r"""
with d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from documents),
b as (select item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w from benchmark),
win as (select distinct item_id, least(len(w), 10) as n, array_to_string(w[k : k + 9], ' ') as phrase from (select *, unnest(range(1, greatest(2, len(w) - 8))) as k from b where len(w) > 0)),
sizes as (select distinct n from win),
occ as (select d.doc_id, p.k, s.n, array_to_string(w[p.k : p.k + s.n - 1], ' ') as phrase from d, sizes s, lateral (select unnest(range(1, len(w) - s.n + 2)) as k) p),
hits as (select distinct o.doc_id, o.k, o.n from occ o where exists (select 1 from win where win.n = o.n and win.phrase = o.phrase)),
cover as (select doc_id, count(distinct x) as n_hit from (select doc_id, unnest(range(k, k + n)) as x from hits) group by all),
items as (select o.doc_id, count(distinct item_id) as n_items, string_agg(distinct cast(item_id as varchar), ',' order by cast(item_id as varchar)) as ids from occ o join win on win.n = o.n and win.phrase = o.phrase group by all)
select d.doc_id, cast(len(w) as bigint) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, sha256(coalesce(ids, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join cover using (doc_id) left join items using (doc_id)
"""


def op2_licenses(spark, sf_dir):
    """Licensed paragraphs of every document."""
    return license_scan.scan(table(spark, sf_dir, "documents"))


def op3_main_text(spark, sf_dir):
    """The article text of every page."""
    return html_blocks.main_text(table(spark, sf_dir, "pages"))


def op4_pieces(spark, sf_dir):
    """Sampled pieces of every document, decoded again."""
    from latticegraph import _tokenizer_assets

    return piece_sampler.encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op5_quality(spark, sf_dir):
    """The quality score of every document."""
    return quality_knn.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_personal_data(spark, sf_dir):
    """Personal-data spans of every document."""
    return pii.spans(table(spark, sf_dir, "documents"))


def op7_language(spark, sf_dir):
    """The language of every document."""
    return langid.identify(table(spark, sf_dir, "documents"))


def op8_token_files(spark, sf_dir):
    """Token counts, places and checksums of every document, from the files."""
    from latticegraph import _tokenizer_assets

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return token_files.read(spark, token_files.write(docs, _tokenizer_assets.path("byte_bpe_50k.json")))


def op9_near_duplicates(spark, sf_dir):
    """The near-duplicate component of every document."""
    return minhash.near_duplicates(table(spark, sf_dir, "documents"))


OP9_SQL = r"""
with recursive d as (select doc_id, [v for v in string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+') if v <> ''] as w from documents),
s as materialized (select distinct doc_id, array_to_string(w[k : k + 4], ' ') as g from (select *, unnest(range(1, greatest(2, len(w) - 3))) as k from d where len(w) > 0)),
n as materialized (select doc_id, count(*) as n from s group by all),
both_have as (select a.doc_id as x, b.doc_id as y, count(*) as c from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by all),
links as materialized (select x, y from both_have join n p on p.doc_id = x join n q on q.doc_id = y where 100 * c >= 75 * (p.n + q.n - c)),
edges as materialized (select x, y from links union select y, x from links),
reach(id, root) as (select doc_id, doc_id from d union select e.y, r.root from reach r join edges e on e.x = r.id where r.root < e.y)
select d.doc_id, coalesce(n.n, 0) as n_shingles, min(root) as component_id, min(root) = d.doc_id as kept
from d left join n using (doc_id) join reach on reach.id = d.doc_id group by d.doc_id, n.n
"""


def op10_top_k(spark, sf_dir):
    """The 20 best partners of every twentieth vector."""
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, 20)


OP10_SQL = """
with v as (select vec_id, [floor(64 * cast(x as double)) for x in embedding] as e from embeddings),
s as (select q.vec_id as query_id, c.vec_id, cast(list_inner_product(q.e, c.e) as bigint) as score from v q join v c on q.vec_id % 20 = 0 and q.vec_id <> c.vec_id)
select query_id, cast(r as integer) as rank, vec_id, score
from (select *, row_number() over (partition by query_id order by score desc, vec_id) as r from s) where r <= 20
"""


def pipeline(spark, sf_dir):
    """The five stages of the corpus pipeline."""
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries():
    return {f.__name__: f for f in (op1_decontaminate, op2_licenses, op3_main_text, op4_pieces, op5_quality, op6_personal_data, op7_language, op8_token_files, op9_near_duplicates, op10_top_k, pipeline)}


def oracle_sql():
    return {"op1_decontaminate": OP1_SQL, "op9_near_duplicates": OP9_SQL, "op10_top_k": OP10_SQL}
