"""Registered queries of the training-data operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import table


def vocabulary(name: str) -> str:
    from series_engine import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_subspace_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .subspace_join import near_vectors

    return near_vectors(table(spark, sf_dir, "embeddings"))


def op2_pii_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pii_transducer import find_pii

    return find_pii(table(spark, sf_dir, "documents"))


def op3_patched_token_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .patched_blocks import token_files

    return token_files(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op4_language_fusion(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language_fusion import identify

    return identify(table(spark, sf_dir, "documents"))


def op5_simhash_bktree(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .simhash_bktree import simhash_groups

    return simhash_groups(table(spark, sf_dir, "documents"))


def op6_tiered_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack_documents

    return pack_documents(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def op7_string_tiling(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .string_tiling import contaminated

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_warc_transactions(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc_transactions import archive_round_trip

    return archive_round_trip(table(spark, sf_dir, "pages"))


def op9_licence_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .licence_index import scan_licences

    return scan_licences(table(spark, sf_dir, "documents"))


def op10_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .html_blocks import extract_text

    return extract_text(table(spark, sf_dir, "pages"))


#: Queries that SQL can say: all pairs of vectors and what is reachable by links, and digests of payloads.
ORACLES: dict[str, str] = {
    "op1_subspace_near_dedup": """
        with recursive usable as (
            select vec_id, list_transform(embedding, lambda x: x::double) as v from embeddings
            where vec_id is not null and len(embedding) > 0 and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
              and len(list_filter(embedding, lambda x: x <> 0)) > 0
        ),
        links as (
            select a.vec_id as a, b.vec_id as b from usable a join usable b on a.vec_id <> b.vec_id and len(a.v) = len(b.v)
            where list_cosine_similarity(a.v, b.v) >= 0.95
        ),
        reach(vec_id, other) as (
            select vec_id, vec_id from embeddings union select r.vec_id, l.b from reach r join links l on l.a = r.other
        ),
        least as (select vec_id, min(other) as component_id from reach group by vec_id),
        counts as (select a as vec_id, count(*) as n from links group by a)
        select e.vec_id, coalesce(c.n, 0)::bigint as n_links, l.component_id, e.vec_id = l.component_id as kept
        from embeddings e join least l on l.vec_id = e.vec_id left join counts c on c.vec_id = e.vec_id
    """,
    "op8_warc_transactions": """
        with bodies as (select page_id, encode(coalesce(html, '')) as body from pages),
        digests as (select page_id, octet_length(body) as size, sha1(body) as hex, min(page_id) over (partition by body) as first from bodies)
        select page_id, size::bigint as payload_bytes,
            list_aggregate(list_transform(range(0, 32), lambda k: 'ABCDEFGHIJKLMNOPQRSTUVWXYZ234567'[
                ((('0x' || hex[(k // 4 * 5 + 1):(k // 4 * 5 + 5)])::bigint >> (15 - 5 * (k % 4))::bigint) & 31) + 1]), 'string_agg', '') as payload_digest,
            case when page_id = first then 'response' else 'revisit' end as record_type,
            case when page_id <> first then first end as refers_to
        from digests
    """,
}

QUERIES = {
    f.__name__: f
    for f in (
        op1_subspace_near_dedup, op2_pii_transducer, op3_patched_token_blocks, op4_language_fusion, op5_simhash_bktree, op6_tiered_packing,
        op7_string_tiling, op8_warc_transactions, op9_licence_index, op10_html_blocks,
    )
}
