"""A corpus pipeline of five operators: toxicity, near duplicates, secrets, source mix, token ids.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last
return the columns of ``documents``. Toxicity drops the documents it rejects, the Jaccard join keeps
one document (least id) of each group, the secret scan replaces secrets in the texts, the mix repeats or drops
documents to meet each source's target (a last copy may be cut to its words), and BPE encodes.

Rows with a null doc_id pass all stages as documents of their own; null texts count as empty, are kept by the
first three stages and take no words in the mix. Of rows that tie, or share an id, the join keeps one an id and the
mix decides row by row. Very long texts are documents like others. Columns beyond those of ``documents``, whatever
their names, come through the first four stages. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from clonegraph.llm import bpe, jaccard_join, mixing, secrets, toxicity
from clonegraph.llm.queries import encoder, table
from clonegraph.llm.runtime import materialize


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.scored(docs, model).where(F.col("toxicity") < toxicity.CUT).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard_join.keep_one(docs)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source, n_tokens and token_ids of every row that was kept."""
    rows = bpe.encoded(docs.select("doc_id", "source", "text"), encoder())
    return rows.select("doc_id", "source", F.size("token_ids").cast("long").alias("n_tokens"), "token_ids")


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard_join", drop_near_duplicates),
    ("secret_scans", redact_secrets),
    ("source_mix", mix_sources),
    ("byte_level_bpe", encode),
]

# Learnt models, encodings and an order by hashes are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
