"""One query for each operator of this subpackage, over whole tables, and SQL where it can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, jaccard_join, maxscore, minhash, mixing, secrets, suffix_dedup, token_files, toxicity, url_filter

TOKEN_FILE, TOKEN_RANKS = "byte_bpe_50k.json", "byte_bpe_multi_50k.tiktoken"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path(name: str) -> str:
    from clonegraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encoder(path: str | None = None) -> bpe.Encoder:
    from clonegraph import _tokenizer_assets

    return bpe.Encoder(bpe.load(path or tokenizer_path(TOKEN_RANKS)), _tokenizer_assets.PATTERN)


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(table(spark, sf_dir, "documents"))


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.digest(table(spark, sf_dir, "documents"))


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.digest(table(spark, sf_dir, "documents"))


def op4_token_files(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return token_files.digest(table(spark, sf_dir, "documents"), path or tokenizer_path(TOKEN_FILE))


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages"))


def op6_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.digest(table(spark, sf_dir, "documents"))


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.linked(table(spark, sf_dir, "documents"))


def op8_bpe(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return bpe.digest(table(spark, sf_dir, "documents"), encoder(path))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.digest(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maxscore.digest(table(spark, sf_dir, "embeddings"))


def fingerprint_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links of distinct texts (least ids) by banded fingerprints, verified on the shingles."""
    return minhash.near_pairs(table(spark, sf_dir, "documents")).withColumn("jaccard", F.round("jaccard", 6))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_secret_scan, op2_suffix_dedup, op3_source_mix, op4_token_files, op5_url_filter, op6_fingerprints, op7_jaccard_join, op8_bpe, op9_toxicity, op10_exact_top_k, fingerprint_pairs)
}

#: Documents' distinct five-word shingles, links and components; {docs} names the table.
JACCARD_SQL = """
    WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM {docs}),
    g AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))
                                              WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM w),
    n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
    p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS i FROM g x JOIN g y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY 1, 2),
    l AS (SELECT a, b FROM p JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * i >= 75 * (na.n + nb.n - i)),
    r AS (SELECT doc_id, doc_id AS m FROM w UNION SELECT l.b, r.m FROM r JOIN l ON l.a = r.doc_id AND r.m < l.b),
    c AS (SELECT doc_id, min(m) AS component_id FROM r GROUP BY doc_id)
"""

SQL: dict[str, str] = {
    "op7_jaccard_join": JACCARD_SQL.format(docs="documents")
    + "SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id FROM w LEFT JOIN n ON n.doc_id = w.doc_id JOIN c ON c.doc_id = w.doc_id",
    "fingerprint_pairs": JACCARD_SQL.format(docs="(SELECT min(doc_id) AS doc_id, coalesce(text, '') AS text FROM documents WHERE doc_id IS NOT NULL GROUP BY 2)")
    + "SELECT p.a, p.b, round(p.i / (x.n + y.n - p.i), 6) AS jaccard FROM p JOIN n x ON x.doc_id = p.a JOIN n y ON y.doc_id = p.b WHERE p.a < p.b AND 100 * p.i >= 75 * (x.n + y.n - p.i)",
    "op10_exact_top_k": """
        WITH v AS (SELECT vec_id, min(list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT))) AS v
                   FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
                     AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 GROUP BY vec_id),
             e AS (SELECT vec_id, generate_subscripts(v, 1) AS i, unnest(v) AS x FROM v),
             s AS (SELECT q.vec_id AS query_id, c.vec_id AS vec_id, CAST(sum(q.x * c.x) AS BIGINT) AS score
                   FROM e q JOIN e c ON q.i = c.i AND q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0 GROUP BY 1, 2),
             r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 20
    """,
}
