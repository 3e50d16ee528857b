"""Document fingerprints by MinHash.

A document is its set of five-word shingles (words between ASCII white space, A-Z lower-cased).
Each universal hash a*x+b (a odd, modulo 2**64) orders all shingles; a fingerprint holds, for each
of them, 16 mixed bits of the least value. The share of equal places estimates the Jaccard likeness.

Null texts count as empty; all empty texts share the fingerprint of all ones and have likeness 1
with each other. Equal texts have equal fingerprints, so repeated rows and ties need no rule here.
Rows with a null id are fingerprinted and come last in the order of ids; ``near_pairs`` has no name for
them and leaves them out. Very long texts are hashed whole. Columns of any name come back as they are (an
older ``fingerprint`` is replaced). An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .runtime import as_text, chunks, materialize, partitions, with_field

PERMUTATIONS, WORDS = 128, 5
LEAST_ID = -(1 << 63)
#: Members of a bucket that meet in one cell, about.
CELL = 256


def _coefficients(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(7)
    return rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def signatures(texts: pa.Array, n: int = PERMUTATIONS, k: int = WORDS) -> np.ndarray:
    """A row of n 16-bit least hashes for each text."""
    a, b = _coefficients(n)
    out = np.full((len(texts), n), 0xFFFF, np.uint16)
    for lo, hi, buf, offs in chunks(texts, 1 << 19):
        _, _, hashes, woff = kernels.words(buf, offs)
        x, soff = kernels.shingles(hashes, woff, k)
        some = np.flatnonzero(np.diff(soff))
        if not len(some):
            continue
        at, tmp = soff[some], np.empty_like(x)
        for i in range(n):
            np.multiply(x, a[i], out=tmp)
            tmp += b[i]
            out[lo + some, i] = kernels.mix(np.minimum.reduceat(tmp, at)) >> np.uint64(48)
    return out


def hexed(sig: np.ndarray) -> list[str]:
    return [r.tobytes().hex() for r in sig.astype(">u2")]


def likeness(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return (x == y).mean(axis=1)


def fingerprint(docs: DataFrame, text: str = "text", n: int = PERMUTATIONS) -> DataFrame:
    """``docs`` with ``fingerprint array<int>`` added (an older column of that name is replaced)."""
    kept = docs.drop("fingerprint")

    def run(batches):
        for b in batches:
            sig = signatures(b.column(b.schema.get_field_index(text)).fill_null(""), n)
            flat = pa.ListArray.from_arrays(np.arange(len(sig) + 1, dtype=np.int32) * n, sig.astype(np.int32).ravel())
            yield pa.RecordBatch.from_arrays([*b.columns, flat], names=[*b.schema.names, "fingerprint"])

    return kept.mapInArrow(run, with_field(kept, "fingerprint", "array<int>"))


def distinct_texts(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Texts (h, text) that differ, and the membership (doc_id, h, rep) of every document that has an id.

    Equal texts share ``h`` and ``rep``, the least id that has the text. Rows that share an id keep all their texts.
    """
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text")).where("doc_id is not null").withColumn("h", F.unhex(F.sha2("text", 256)))
    texts = materialize(base.groupBy("h").agg(F.first("text").alias("text"), F.min("doc_id").alias("rep")))
    members = base.select("doc_id", "h").distinct().join(texts.select("h", "rep"), "h").select("doc_id", "h", "rep")
    return texts.select("h", "text"), members


def band_pairs(marked: DataFrame, rows: int = 4) -> DataFrame:
    """All pairs (a, b) of rows (h, fingerprint) that have an equal band, each once.

    A bucket of more than ``CELL`` members is dealt into parts, and each two parts meet in a cell of their own, so no
    task holds a whole bucket. A pair with several equal bands comes from the first of them only.
    """
    n = PERMUTATIONS // rows
    bands = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.xxhash64(F.slice("fingerprint", i * rows + 1, F.lit(rows))))
    keys = materialize(marked.select("h", bands.alias("keys")))
    each = keys.select("h", F.posexplode("keys").alias("band", "key"))
    hot = each.groupBy("band", "key").agg(F.count("*").alias("m")).where("m > 1")
    shared = each.join(hot, ["band", "key"]).join(keys, "h").withColumn("g", F.ceil(F.col("m") / CELL).cast("int"))
    part = F.pmod(F.xxhash64("h"), F.col("g")).cast("int")
    shared = materialize(shared.select("h", "band", "key", "g", part.alias("part"), F.slice("keys", F.lit(1), F.col("band")).alias("before")))
    at = ["band", "key", "i", "j"]
    left = shared.select("band", "key", F.col("part").alias("i"), F.explode(F.sequence("part", F.col("g") - 1)).alias("j"), F.col("h").alias("x"), F.col("before").alias("bx"))
    right = shared.select("band", "key", F.explode(F.sequence(F.lit(0), F.col("part"))).alias("i"), F.col("part").alias("j"), F.col("h").alias("y"), F.col("before").alias("by"))
    met = left.join(right, at).where((F.col("i") < F.col("j")) | (F.col("x") < F.col("y")))
    first = met.where(~F.exists(F.zip_with("bx", "by", lambda u, v: u == v), lambda same: same))
    return first.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))


def near_pairs(docs: DataFrame, threshold: float = 0.75, rows: int = 4) -> DataFrame:
    """Near-duplicate links (a, b, jaccard), a < b, of banded fingerprints, verified on the shingles.

    Equal texts stand for one another: links are between the least ids of distinct texts, and ``distinct_texts`` gives
    the membership. All pairs of texts with an equal band are compared, whatever the band's size; texts without an equal
    band are not (at likeness 0.75 and 32 bands of 4 places, about 5 pairs in a million). Texts without words have no links.
    """
    texts, members = distinct_texts(docs)

    def sets(batches):
        for b in batches:
            got = []
            for _, _, buf, offs in chunks(b.column(1)):
                _, _, hashes, woff = kernels.words(buf, offs)
                x, soff = kernels.shingles(hashes, woff)
                got += [kernels.distinct(x[s:e]).view(np.int64) for s, e in zip(soff, soff[1:])]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.list_(pa.int64()))], names=["h", "s"])

    shingled = materialize(texts.mapInArrow(sets, "h binary, s array<long>").where(F.size("s") > 0))
    pairs = band_pairs(fingerprint(texts).join(shingled.select("h"), "h", "left_semi"), rows)
    reps = members.select("h", "rep").distinct()
    side = lambda c, s, r: shingled.join(reps, "h").select(F.col("h").alias(c), F.col("s").alias(s), F.col("rep").alias(r))
    both = F.size(F.array_intersect("sa", "sb"))
    found = pairs.join(side("a", "sa", "ra"), "a").join(side("b", "sb", "rb"), "b").select("ra", "rb", (both / (F.size("sa") + F.size("sb") - both)).alias("jaccard")).where(F.col("jaccard") >= threshold)
    # texts of one id can make the same link twice
    linked = found.where("ra <> rb").groupBy(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b"))
    return linked.agg(F.max("jaccard").alias("jaccard"))


def with_next(docs: DataFrame) -> DataFrame:
    """Rows dealt by blocks of descending doc_id, each block followed by a copy of the row after it.

    Columns: block, halo (0 own, 1 copy), key, doc_id, text. The last block is followed by the
    first row. Blocks come from quantiles of the ids; their first ids, one for each block, are
    all that reaches the driver. A null doc_id comes last.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text")).withColumn("key", F.coalesce("doc_id", F.lit(LEAST_ID)))
    n = 4 * partitions(spark)
    cuts = rows.agg(F.percentile_approx("key", [i / n for i in range(1, n)], 20 * n).alias("q")).first()["q"] or []
    cuts = sorted(set(cuts))
    at = F.array(*[F.lit(c) for c in cuts]) if cuts else F.array().cast("array<long>")
    block = (F.lit(len(cuts)) - F.size(F.filter(at, lambda c: c < F.col("key")))).cast("int")
    firsts = sorted((r["block"], r["key"]) for r in rows.select("key").withColumn("block", block).groupBy("block").agg(F.max("key").alias("key")).collect())
    if not firsts:
        return rows.select(F.lit(0).alias("block"), F.lit(0).alias("halo"), "key", "doc_id", "text")
    follows = {}
    for i, (_, key) in enumerate(firsts):
        follows[key] = firsts[i - 1][0]
    halo = rows.where(F.col("key").isin(list(follows))).withColumn("block", F.element_at(F.create_map(*[F.lit(x) for kv in follows.items() for x in kv]), F.col("key")))
    own = rows.withColumn("block", block).withColumn("halo", F.lit(0))
    out = own.unionByName(halo.withColumn("halo", F.lit(1))).select("block", "halo", "key", "doc_id", "text")
    return out.repartition(partitions(spark), "block").sortWithinPartitions("block", "halo", F.desc("key"), "text")


def edited(text: str, following: str) -> str:
    """``text`` with its last half (code points, rounded down) replaced by the first as many of ``following``."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def digest(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edited form, and their likenesses."""

    def emit(ids, texts, after):
        made = [edited(t, f) for t, f in zip(texts, after)]
        sig, new = signatures(pa.array([*texts, after[-1]])), signatures(pa.array(made))
        return pa.RecordBatch.from_arrays(
            [pa.array(ids, pa.int64()), pa.array([len(t) for t in texts], pa.int64()), pa.array([hashlib.sha256(t.encode()).hexdigest() for t in made]), pa.array(hexed(sig[:-1])), pa.array(hexed(new)), pa.array(likeness(sig[:-1], new)), pa.array(likeness(sig[:-1], sig[1:]))],
            names=["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
        )

    def run(batches):
        ids, texts, block, size = [], [], None, 0
        for b in batches:
            for at, halo, i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(3).to_pylist(), b.column(4).to_pylist()):
                if texts and (block == at) and (halo or size > 1 << 23):
                    yield emit(ids, texts, [*texts[1:], t])
                    ids, texts, size = [], [], 0
                if not halo:
                    block = at
                    ids.append(i)
                    texts.append(t)
                    size += len(t)

    return with_next(docs).mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
