"""Queries of the subpackage's operators over the given tables, with their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import functions as F

from .common import table
from .exact_dedup import copy_classes
from .html_extract import extract
from .license_scan import license_report
from .mixing import mix
from .packing import pack
from .pii import pseudonymise
from .repeats import remove_repeats
from .simhash import near_duplicates
from .top_k import top_k
from .toxicity import score, train


def op1_ball_tree_top_k(spark, sf_dir):
    return top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op2_license_scan(spark, sf_dir):
    return license_report(table(spark, sf_dir, "documents"))


def op3_main_text(spark, sf_dir):
    return extract(table(spark, sf_dir, "pages"))


def op4_toxic_clauses(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    grammar = train(docs, table(spark, sf_dir, "labels"), use=~held_out)
    scored = score(docs, grammar)
    return scored.select("doc_id", F.coalesce(held_out, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op5_exact_dedup(spark, sf_dir):
    return copy_classes(table(spark, sf_dir, "documents"), keep="max")


def op6_simhash(spark, sf_dir):
    return near_duplicates(table(spark, sf_dir, "documents"))


def op7_source_mix(spark, sf_dir):
    return mix(table(spark, sf_dir, "documents"))


def op8_feistel_pseudonyms(spark, sf_dir):
    out = pseudonymise(table(spark, sf_dir, "documents"), key="a key for the test tables")
    return out.select("doc_id", "text", "n_private", "kinds")


def op9_repeated_windows(spark, sf_dir):
    return remove_repeats(table(spark, sf_dir, "documents")).drop("kept")


def op10_cost_packing(spark, sf_dir):
    from minimax_cuts import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


QUERIES = {f.__name__: f for f in (
    op1_ball_tree_top_k, op2_license_scan, op3_main_text, op4_toxic_clauses, op5_exact_dedup,
    op6_simhash, op7_source_mix, op8_feistel_pseudonyms, op9_repeated_windows, op10_cost_packing,
)}

SQL = {
    "op1_ball_tree_top_k": """
        WITH usable AS (
            SELECT vec_id, list_transform(embedding, lambda x: floor(256 * CAST(x AS DOUBLE))) AS v FROM embeddings
            WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
              AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
        ), scored AS (
            SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score
            FROM usable q JOIN usable c ON q.vec_id <> c.vec_id AND len(q.v) = len(c.v) WHERE q.vec_id % 50 = 0
        )
        SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
        FROM scored QUALIFY rank <= 5
    """,
    "op5_exact_dedup": """
        SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size,
               row_number() OVER (PARTITION BY coalesce(text, '') ORDER BY doc_id DESC NULLS LAST) = 1 AS kept, sha256(coalesce(text, '')) AS text_sha256
        FROM documents WINDOW same AS (PARTITION BY coalesce(text, ''))
    """,
    "op7_source_mix": r"""
        WITH sizes AS (
            SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size,
                   md5('mix-1:' || coalesce(CAST(doc_id AS VARCHAR), 'null') || ':' || md5(coalesce(text, ''))) AS digest FROM documents
        ), sources AS (
            SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sizes GROUP BY source
        ), weighed AS (
            SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w FROM sources
        ), levels AS (
            SELECT *, 2 * source_size AS cap, CAST(sum(source_size) OVER () AS BIGINT) * 150 AS everything FROM weighed
        ), candidates AS (  -- the level at which a source is full, if those of lower ratio are
            SELECT a.source, a.source_size, a.w, a.cap, a.everything,
                   a.cap * 100 * CAST(sum(CASE WHEN b.cap / b.w >= a.cap / a.w THEN b.w ELSE 0 END) AS BIGINT)
                   <= (a.everything - 100 * CAST(sum(CASE WHEN b.cap / b.w < a.cap / a.w THEN b.cap ELSE 0 END) AS BIGINT)) * a.w AS is_full
            FROM levels a, levels b GROUP BY a.source, a.source_size, a.w, a.cap, a.everything
        ), shared AS (
            SELECT *, everything - 100 * CAST(sum(CASE WHEN is_full THEN cap ELSE 0 END) OVER () AS BIGINT) AS rest,
                   CAST(sum(CASE WHEN is_full THEN 0 ELSE w END) OVER () AS BIGINT) AS rest_w FROM candidates
        ), targets AS (
            SELECT source, source_size, is_full, CASE WHEN is_full THEN CAST(cap AS DOUBLE) ELSE CAST(rest * w AS DOUBLE) / CAST(100 * rest_w AS DOUBLE) END AS target,
                   CASE WHEN is_full THEN 0 ELSE rest // 1600 END AS house FROM shared
        ), offers AS (  -- a seat is a block of 16 words; the highest quotients of the whole house
            SELECT source, house, target / (2 * unnest(range(1, house + 1)) - 1) AS quotient FROM targets WHERE target > 0
        ), won AS (
            SELECT source, count(*) AS seats FROM (SELECT * FROM offers QUALIFY row_number() OVER (ORDER BY quotient DESC, source NULLS LAST) <= house) GROUP BY source
        ), shards AS (
            SELECT s.*, t.source_size, t.target, t.is_full, CAST('0x' || substr(digest, 1, 8) AS BIGINT) % (t.source_size // 65536 + 1) AS shard
            FROM sizes s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source
        ), rings AS (
            SELECT *, CAST(sum(size) OVER (PARTITION BY source, shard) AS BIGINT) AS ring,
                   CAST(coalesce(sum(size) OVER (PARTITION BY source, shard ORDER BY digest, size, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS start
            FROM shards
        ), shard_offers AS (  -- the seats of a source go to its shards by their words, in the same way
            SELECT r.source, r.shard, w.seats, r.ring / CAST(2 * unnest(range(1, w.seats + 1)) - 1 AS DOUBLE) AS quotient
            FROM (SELECT DISTINCT source, shard, ring FROM rings WHERE ring > 0) r JOIN won w ON r.source IS NOT DISTINCT FROM w.source
        ), shard_won AS (
            SELECT source, shard, count(*) AS seats
            FROM (SELECT * FROM shard_offers QUALIFY row_number() OVER (PARTITION BY source ORDER BY quotient DESC, shard) <= seats) GROUP BY source, shard
        ), quotas AS (
            SELECT r.*, CASE WHEN is_full THEN 2 * ring ELSE least(16 * coalesce(w.seats, 0), 2 * ring) END AS quota
            FROM rings r LEFT JOIN shard_won w ON r.source IS NOT DISTINCT FROM w.source AND r.shard = w.shard
        ), turns AS (
            SELECT *, CASE WHEN ring > 0 THEN quota // ring ELSE 0 END AS rounds FROM quotas
        )
        SELECT doc_id, size, source_size, target,
               rounds * size + greatest(0, least(size, quota - rounds * ring - start)) AS taken
        FROM turns
    """,
}
