"""The registered queries of the corpus operators, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, html, kneser, langid, linedup, mixing, neardup, search, tokens, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path() -> str:
    from agglib import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linedup.line_membership(_table(spark, sf_dir, "documents"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op3_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract_pages(_table(spark, sf_dir, "pages"))


def op4_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(_table(spark, sf_dir, "documents"), percent=85)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(_table(spark, sf_dir, "documents"))


def op6_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kneser.language_model_scores(_table(spark, sf_dir, "documents"), order=3)


def op7_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.round_trip(_table(spark, sf_dir, "documents"), tokenizer_path())


def op8_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.top_k(_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(_table(spark, sf_dir, "pages"))


def op10_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_report(_table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_line_dedup, op2_decontaminate, op3_html_text, op4_near_dedup, op5_language_id, op6_lm_score, op7_token_shards, op8_topk_search, op9_warc, op10_mix_sources)
}

#: Base32 of a 40-digit hex string: eight digits of five bits from each five bytes.
_BASE32 = "list_aggregate(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + ((('0x' || substr({hex}, 10 * (i // 8) + 1, 10))::BIGINT >> (35 - 5 * (i % 8))) & 31)::BIGINT, 1)), 'string_agg', '')"

def _tokens_sql(text: str) -> str:
    plain = f"trim(regexp_replace(lower(coalesce({text}, '')), '[\\x09-\\x0D]', ' ', 'g'))"
    return f"CASE WHEN {plain} = '' THEN [] ELSE string_split_regex({plain}, ' +') END"


def _runs_sql(source: str, keys: str) -> str:
    """Every run of three tokens: an accepted window of nine tokens or more always holds one that agrees, wherever its substitutions are."""
    return f"SELECT {keys}, i AS pos, concat_ws(' ', w[i + 1], w[i + 2], w[i + 3]) AS seed FROM (SELECT *, unnest(range(0, len(w) - 2)) AS i FROM {source} WHERE len(w) >= {decontam.MIN_ITEM})"


ORACLE_SQL: dict[str, str] = {
    "op2_decontaminate": f"""
        WITH d AS (SELECT doc_id, {_tokens_sql('text')} AS w FROM documents),
        b AS (SELECT w, count(*) AS copies, row_number() OVER () AS item FROM (SELECT {_tokens_sql('text')} AS w FROM benchmark) WHERE len(w) >= {decontam.MIN_ITEM} GROUP BY w),
        ds AS ({_runs_sql('d', 'doc_id')}), bs AS ({_runs_sql('b', 'item')}),
        h AS (SELECT DISTINCT doc_id, item, ds.pos - bs.pos AS off FROM ds JOIN bs ON ds.seed = bs.seed),
        a AS (SELECT h.doc_id, h.item, b.copies, d.w AS own, b.w AS it, off, greatest(0, -off) AS st, least(len(b.w) - greatest(0, -off), len(d.w) - greatest(0, off)) AS n, least(13, len(b.w)) AS wide FROM h JOIN d ON h.doc_id = d.doc_id JOIN b ON h.item = b.item),
        s AS (SELECT *, list_transform(range(0, n), lambda k: CASE WHEN own[greatest(0, off) + k + 1] = it[st + k + 1] THEN 1 ELSE 0 END) AS same FROM a),
        g AS (SELECT doc_id, item, copies, CASE WHEN n < wide THEN 0 ELSE list_max(list_transform(range(1, n - wide + 2), lambda i: list_sum(list_slice(same, i, i + wide - 1)))) END / wide::DOUBLE AS agreement FROM s),
        f AS (SELECT doc_id, sum(copies) AS n_items, max(agreement) AS agreement FROM (SELECT doc_id, item, any_value(copies) AS copies, max(agreement) AS agreement FROM g WHERE agreement >= 0.8 GROUP BY doc_id, item) GROUP BY doc_id)
        SELECT documents.doc_id, f.doc_id IS NOT NULL AS contaminated, coalesce(n_items, 0)::BIGINT AS n_items, coalesce(agreement, 0)::DOUBLE AS agreement
        FROM documents LEFT JOIN f ON documents.doc_id = f.doc_id""",
    "op4_near_dedup": r"""
        WITH RECURSIVE w AS (
            SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
        s AS (
            SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS sh FROM w),
        n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
        p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY 1, 2),
        l AS (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= 85 * (a.n + b.n - c)),
        e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
        r(doc_id, reach) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, e.y FROM r JOIN e ON e.x = r.reach)
        SELECT d.doc_id, coalesce(max(n.n), 0)::BIGINT AS n_shingles, min(reach) AS component_id, d.doc_id = min(reach) AS kept
        FROM documents d JOIN r ON r.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id GROUP BY d.doc_id""",
    "op8_topk_search": """
        WITH v AS (
            SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS q FROM embeddings
            WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
        s AS (
            SELECT a.vec_id AS query_id, b.vec_id AS vec_id, list_inner_product(a.q, b.q)::BIGINT AS score
            FROM v a JOIN v b ON a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id AND len(a.q) = len(b.q))
        SELECT query_id, rank::INTEGER AS rank, vec_id, score
        FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 10""",
    "op9_warc": f"""
        WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
        d AS (SELECT page_id, strlen(body)::BIGINT AS payload_bytes, sha1(body) AS h, max(page_id) OVER (PARTITION BY body) AS top FROM p)
        SELECT page_id, payload_bytes, {_BASE32.format(hex="h")} AS payload_digest,
               CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
               CASE WHEN page_id = top THEN NULL ELSE top END AS refers_to
        FROM d""",
}
