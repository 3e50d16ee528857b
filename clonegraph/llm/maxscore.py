"""Exact top-k inner products by MaxScore.

Components are turned into integers. A shard of candidates keeps them in blocks of rows with like greatest
components; a block has a posting list for each dimension (the column of its components) with its least and
greatest value, which bound what a query's weight can gain there. For each query and block, dimensions are
put in order of bound and are essential until the bounds of the others alone stay below the query's floor, its
k-th score so far. Essential postings are traversed for the whole block; the others are probed, a few at a time,
only for candidates whose sum and rest of the bounds still compete. Blocks come in order of bound, so floors
rise early, and the first block below the floor ends the shard.

A first round asks one shard for each query; its k-th score there is the floor with which the query goes to all
shards, so that shards give little more than what belongs to the answer. They are merged at the end. Each
candidate is moved once a round; query blocks are repeated for the shards. A task holds one shard (of bounded
size) and one query block at a time.

Null vectors and vectors holding null or non-finite components take no part; shorter vectors count as filled with
zeros. Ties go to the smaller id. Rows that share an id count once (the vector that orders first). Rows with a null
id take no part. Columns besides vec_id and embedding, whatever their names, are not read. An empty table gives
an empty result. There are no texts here; a vector of any length is one row.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .runtime import materialize, partitions

SCALE, K, QUERY_BLOCK, ROW_BLOCK, PROBE = 64, 20, 2048, 2048, 8
#: Candidates of a shard at most (about), and at least where there are tasks to fill.
SHARD_MOST, SHARD_LEAST = 1 << 16, 1 << 10
NO_FLOOR = -(1 << 62)


def usable(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    """vec_id and integer vector of all rows that take part."""
    v = F.col("embedding").cast("array<double>")
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).where("vec_id is not null and v is not null")
    rows = rows.where(~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))))
    rows = rows.groupBy("vec_id").agg(F.min("v").alias("v"))
    return rows.select("vec_id", F.transform("v", lambda x: F.floor(x * scale).cast("long")).alias("v"))


def _pack(ids: list[int], vectors: list[list[int]]) -> dict:
    dims = max((len(v) for v in vectors), default=0)
    m = np.zeros((len(ids), dims), np.int64)
    for i, v in enumerate(vectors):
        m[i, : len(v)] = v
    narrow = m.astype(np.int16)
    data = b"h" + narrow.tobytes() if (narrow == m).all() else b"q" + m.tobytes()
    return {"ids": np.array(ids, np.int64).tobytes(), "dims": dims, "data": data}


def _unpack(ids: bytes, dims: int, data: bytes) -> tuple[np.ndarray, np.ndarray]:
    i = np.frombuffer(ids, np.int64)
    return i, np.frombuffer(data[1:], np.int16 if data[:1] == b"h" else np.int64).reshape(len(i), dims).astype(np.int64)


PACKED = pa.schema([("group", pa.int32()), ("ids", pa.binary()), ("dims", pa.int32()), ("data", pa.binary()), ("floors", pa.binary())])
PACKED_DDL = "group int, ids binary, dims int, data binary, floors binary"


def packed(rows: DataFrame, size: int) -> DataFrame:
    """Rows (group, vec_id, v, floor), sorted by group within partitions, as blocks of at most ``size`` vectors of one group."""

    def run(batches):
        group, ids, vecs, floors = None, [], [], []
        made = lambda: pa.RecordBatch.from_pylist([{"group": group, **_pack(ids, vecs), "floors": np.array(floors, np.int64).tobytes()}], PACKED)
        for b in batches:
            for g, i, v, f in zip(*(b.column(c).to_pylist() for c in range(4))):
                if ids and (g != group or len(ids) >= size):
                    yield made()
                    ids, vecs, floors = [], [], []
                group = g
                ids.append(i)
                vecs.append(v)
                floors.append(f)
        if ids:
            yield made()

    return rows.mapInArrow(run, PACKED_DDL)


class Shard:
    """Candidates as posting lists by block and dimension."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        peak = np.abs(vectors).argmax(axis=1) if vectors.shape[1] else np.zeros(len(ids), np.int64)
        sign = np.take_along_axis(vectors, peak[:, None], 1)[:, 0] >= 0 if vectors.shape[1] else peak
        order = np.lexsort((ids, sign, peak))
        self.ids, self.dims, self.most = ids[order], vectors.shape[1], int(np.abs(vectors).max(initial=0))
        columns = vectors[order].T
        self.at = list(range(0, len(ids), ROW_BLOCK))
        self.postings = [np.ascontiguousarray(columns[:, lo : lo + ROW_BLOCK]) for lo in self.at]
        self.low = np.stack([x.min(axis=1) for x in self.postings]) if self.at else np.zeros((0, self.dims), np.int64)
        self.high = np.stack([x.max(axis=1) for x in self.postings]) if self.at else self.low
        self.kind: dict = {}
        self.made, self.whole = 0, 0  # products made, and what comparing all would make

    def lists(self, kind):
        """Posting lists as numbers in which sums are exact."""
        if kind not in self.kind:
            self.kind = {kind: [x.astype(kind) for x in self.postings]}
        return self.kind[kind]

    def best(self, own: int, query: np.ndarray, k: int, floor: int = NO_FLOOR) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of the k best candidates but ``own`` with a score of ``floor`` or more."""
        q = np.zeros(self.dims, np.int64)
        n = min(len(query), self.dims)
        q[:n] = query[:n]
        exact = np.float64 if int(np.abs(q).max(initial=0)) * self.most * max(1, self.dims) < 1 << 52 else object
        q, lists = q.astype(exact), self.lists(exact)
        bound = np.maximum(q * self.low, q * self.high)
        total = bound.sum(axis=1)
        ids, got = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for b in np.argsort(-total, kind="stable"):
            self.whole += self.dims * lists[b].shape[1]
            if total[b] < floor:
                continue
            order = np.argsort(-bound[b], kind="stable")
            rest = np.append(np.cumsum(bound[b][order][::-1])[::-1], 0)  # bound of this dimension and those after it
            done = int((rest[:-1] >= floor).sum())  # essential: without them nothing reaches the floor
            here = order[:done]
            score = q[here] @ lists[b][here] if done else np.zeros(lists[b].shape[1], exact)
            self.made += done * lists[b].shape[1]
            alive = np.flatnonzero(score + rest[done] >= floor)
            score = score[alive]
            while done < self.dims and len(alive):
                here = order[done : done + PROBE]
                score = score + q[here] @ lists[b][here[:, None], alive]
                self.made += len(here) * len(alive)
                done += len(here)
                keep = score + rest[done] >= floor
                alive, score = alive[keep], score[keep]
            found = self.ids[self.at[b] + alive]
            other = found != own
            ids, got = np.concatenate([ids, found[other]]), np.concatenate([got, score[other].astype(np.int64)])
            top = np.lexsort((ids, -got))[:k]
            ids, got = ids[top], got[top]
            if len(got) == k:
                floor = max(floor, int(got[-1]))
        return ids, got


def answers(queries: DataFrame, shards: DataFrame, n: int, k: int) -> DataFrame:
    """(query_id, vec_id, score): what each shard gives for the packed query blocks (group: the shard they go to)."""
    both = shards.withColumn("kind", F.lit(0)).unionByName(queries.withColumn("kind", F.lit(1)))
    work = both.repartition(min(n, 4 * partitions(shards.sparkSession)), "group").sortWithinPartitions("group", "kind", "ids")

    def run(batches):
        at, held, shard = None, [], None
        for batch in batches:
            for group, ids, dims, data, floors, kind in zip(*(batch.column(c).to_pylist() for c in range(6))):
                if group != at:
                    at, held, shard = group, [], None
                if kind == 0:
                    held.append(_unpack(ids, dims, data))
                    continue
                if not held and shard is None:
                    continue
                if shard is None:
                    width = max(m.shape[1] for _, m in held)
                    shard, held = Shard(np.concatenate([i for i, _ in held]), np.concatenate([np.pad(m, ((0, 0), (0, width - m.shape[1]))) for _, m in held])), []
                who, q = _unpack(ids, dims, data)
                found = [shard.best(int(i), x, k, int(f)) for i, x, f in zip(who, q, np.frombuffer(floors, np.int64))]
                m = [len(f[0]) for f in found]
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(who, m)), pa.array(np.concatenate([f[0] for f in found])), pa.array(np.concatenate([f[1] for f in found]))], names=["query_id", "vec_id", "score"])

    return work.mapInArrow(run, "query_id long, vec_id long, score long")


def search(rows: DataFrame, is_query: Column, k: int = K) -> DataFrame:
    """query_id, rank, vec_id, score: the k best other rows of each query among ``rows`` (vec_id, v)."""
    spark = rows.sparkSession
    rows = materialize(rows)
    n = rows.count()
    shards = max(1, -(-n // SHARD_MOST), min(2 * partitions(spark), n // SHARD_LEAST))
    spread = lambda df, to: df.withColumn("group", to.cast("int")).select("group", "vec_id", "v", "floor").repartition(min(shards, partitions(spark)), "group").sortWithinPartitions("group", "vec_id")
    none = F.lit(NO_FLOOR).cast("long")
    cands = materialize(packed(spread(rows.withColumn("floor", none), F.pmod(F.xxhash64("vec_id"), F.lit(shards))), ROW_BLOCK))
    asked = rows.where(is_query)
    one = packed(spread(asked.withColumn("floor", none), F.pmod(F.xxhash64("vec_id", F.lit(1)), F.lit(shards))), QUERY_BLOCK)
    floors = answers(one, cands, shards, k).groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("least")).where(F.col("n") == k)
    asked = asked.join(floors.select(F.col("query_id").alias("vec_id"), "least"), "vec_id", "left").withColumn("floor", F.coalesce("least", none))
    queries = packed(spread(asked, F.pmod(F.xxhash64("vec_id"), F.lit(-(-n // QUERY_BLOCK) or 1))), QUERY_BLOCK)
    found = answers(queries.withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(shards - 1)))), cands, shards, k)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def digest(vectors: DataFrame) -> DataFrame:
    return search(usable(vectors), F.col("vec_id") % 20 == 0)
