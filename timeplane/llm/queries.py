"""The registered queries of this subpackage and, where SQL can express them, their oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from timeplane.llm import ann, exact_dedup, html_mincut, jaccard_join, langid, ngram_lm, packing, piece_codec, secret_scan, substring_dedup


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_lm.score(_table(spark, sf_dir, "documents"), order=3)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(_table(spark, sf_dir, "documents"))


def op3_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(_table(spark, sf_dir, "embeddings"))


def op4_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_codec.encode(_table(spark, sf_dir, "documents"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan_digest(_table(spark, sf_dir, "documents"))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(_table(spark, sf_dir, "documents"))


def op7_repeated_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.strip_repeats(_table(spark, sf_dir, "documents"))


def op8_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_mincut.extract(_table(spark, sf_dir, "pages"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_components(_table(spark, sf_dir, "documents"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_kneser_ney, op2_language_id, op3_nearest, op4_piece_codec, op5_secret_scan, op6_exact_dedup,
        op7_repeated_strings, op8_main_text, op9_packing, op10_jaccard_join,
    )
}

ORACLES = {
    "op10_jaccard_join": r"""
        with recursive w as (
            select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as t
            from documents
        ), s as (
            select doc_id, unnest(list_distinct(list_transform(range(1, greatest(len(t) - 3, 2)), lambda i: array_to_string(t[i : i + 4], ' ')))) as g
            from w where len(t) > 0
        ), n as (select doc_id, count(*) as n_shingles from s group by doc_id),
        often as (select g from s group by g having count(*) > 1),
        p as (
            select a.doc_id as x, b.doc_id as y, count(*) as common
            from (select s.* from s semi join often using (g)) a join s b on a.g = b.g and a.doc_id <> b.doc_id
            group by all
        ), links as (
            select x, y from p join n nx on nx.doc_id = x join n ny on ny.doc_id = y
            where 100 * common >= 75 * (nx.n_shingles + ny.n_shingles - common)
        ), reach(a, b) as (
            select doc_id, doc_id from documents union select r.a, l.y from reach r join links l on r.b = l.x
        ), c as (select a as doc_id, min(b) as component_id from reach group by a),
        d as (select x as doc_id, count(*) as n_links from links group by x)
        select c.doc_id, coalesce(n_shingles, 0)::bigint as n_shingles, component_id, coalesce(n_links, 0)::bigint as n_links
        from c left join n using (doc_id) left join d using (doc_id)
    """,
    "op6_exact_dedup": r"""
        with n as (
            select doc_id, length(coalesce(text, '')) as points,
                   regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') as norm
            from documents
        ), g as (
            select doc_id, norm,
                   first_value(doc_id) over (partition by norm order by points desc, doc_id) as keep_id,
                   count(*) over (partition by norm) as group_size
            from n
        )
        select doc_id, keep_id, group_size, doc_id = keep_id as kept, sha256(norm) as text_sha256 from g
    """,
}
