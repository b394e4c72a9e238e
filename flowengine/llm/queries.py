"""The corpus operators' queries over the given tables, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from flowengine.llm import bpe, exact_dedup, licenses, mixing, quality, sharding, simhash, substring, topk, warc
from flowengine.llm.common import documents, only


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 1 over every row and whole text of documents; null counts as empty."""
    return exact_dedup.exact_copies(documents(spark, sf_dir))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 2: a score of every document; labels of the held-out third are not learned from."""
    return quality.score(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 3: every document's place in an order by the target weights of its sources."""
    return mixing.mix(only(documents(spark, sf_dir), "doc_id", "text", "source")).drop("text")


def op4_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 4: license phrases and template spans of every document."""
    return licenses.scan_licenses(documents(spark, sf_dir))


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 5: fingerprint and component of every document, linked at three differing bits or fewer."""
    return simhash.near_duplicates(documents(spark, sf_dir))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 6: digests of token ids and decoded bytes of every document."""
    return bpe.tokenise(documents(spark, sf_dir))


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 7: all documents in 16 shards of nearly equal bytes."""
    return sharding.shard_by_bytes(documents(spark, sf_dir))


def op8_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 8: five nearest vectors of every fiftieth vec_id among all others."""
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return topk.top_k(vectors.where("vec_id % 50 = 0"), vectors)


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 9: every page written to archives and read back."""
    return warc.round_trip(spark.read.parquet(f"{sf_dir}/pages.parquet")).drop("url")


def op10_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operator 10: words of every document that repeat an earlier doc_id for 50 words or more."""
    return substring.repeated_passages(documents(spark, sf_dir))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ours = (op1_exact_dedup, op2_quality, op3_mixing, op4_licenses, op5_simhash, op6_byte_bpe, op7_sharding, op8_top_k, op9_warc, op10_substrings)
    return {f.__name__: f for f in ours}


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

ORACLES = {
    "op1_exact_dedup": f"""
        SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
               doc_id = max(doc_id) OVER g AS kept, sha256(t) AS text_sha256
        FROM (SELECT doc_id, {_LOWER} AS t FROM documents) WINDOW g AS (PARTITION BY t)""",
    "op8_top_k": """
        WITH v AS (
            SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS e
            FROM embeddings
            WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
        s AS (
            SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2])) AS BIGINT) AS score
            FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id),
        r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s)
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5""",
    "op9_warc": """
        WITH p AS (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
        f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first_page FROM p)
        SELECT page_id, payload_bytes, payload_digest,
               CASE WHEN payload_bytes >= 100 AND page_id <> first_page THEN 'revisit' ELSE 'response' END AS record_type,
               CASE WHEN payload_bytes >= 100 AND page_id <> first_page THEN first_page END AS refers_to
        FROM f""",
    "op10_substrings": r"""
        WITH w AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
        windows AS (SELECT doc_id, i, md5(array_to_string(ws[i:i + 49], ' ')) AS k FROM w, unnest(range(1, len(ws) - 48)) AS t(i)),
        lowest AS (SELECT k, min(doc_id) AS lo FROM windows GROUP BY k),
        gone AS (
            SELECT DISTINCT doc_id, p FROM windows JOIN lowest USING (k), unnest(range(i, i + 50)) AS t(p) WHERE doc_id > lo),
        kept AS (
            SELECT doc_id, string_agg(ws[p], ' ' ORDER BY p) AS line, count(*) AS n
            FROM (SELECT doc_id, ws, unnest(range(1, len(ws) + 1)) AS p FROM w) ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id)
        SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(len(ws) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(line, '')) AS kept_sha256
        FROM w LEFT JOIN kept USING (doc_id)""",
}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
