"""Suffix-array dedup of whole texts: repeated byte strings of ``LENGTH`` go, their first occurrence stays.

A byte is removed if a string of LENGTH bytes covers it that also starts earlier (smaller id, or
same id and earlier start), judged on the input. Suffixes are brought together in three steps:

1. Anchors. Every window of LENGTH bytes has an anchor: the leftmost of its least-hashed q-grams.
   Equal windows have equal anchors at equal offsets. Windows with one anchor form a segment, so
   there is a row for about 40 windows: (hash of the anchor, hash of the segment, id, start, windows).
2. A global range sort of these rows (all columns, so no key is ever gathered in one task) finds
   segments that occurred before, whole. Runs that cross a border of the sort are settled with one
   row for each partition. Anchors that no other segment has are done.
3. First occurrences of different segments that share an anchor may still share windows. Their bytes
   are dealt by anchor and 40 bytes beside it, and their suffixes are sorted by bucket-pointer refinement:
   buckets of 8-grams are refined by the bucket of the suffix 8, 16 and 32 bytes on, each round
   reusing the pointers that the last one updated and leaving single buckets alone; the bucket of
   the suffix 36 bytes on completes 100 bytes. All but the first of a bucket are repeats. An anchor
   with more than ``HOT`` different segments is no task's: its windows go through the range sort one by one.

Step 2 and hot anchors are decided by two 64-bit hashes, the rest by bytes.

Null texts are empty; texts under LENGTH bytes keep all. Rows that share an id are documents of their own, in
the order of a hash of their texts; rows equal in id and text are one document (none repeats the other at the
same start). Null ids are one id, after all others. Very long texts go
section by section. Columns besides doc_id and text, whatever their names, are not read. An empty table gives
an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .runtime import as_text, chunks, materialize, partitions

LENGTH, GRAM, SIDE = 100, 20, 40
LAST = (1 << 63) - 1
BATCH, SECTION = 1 << 24, 1 << 22
#: Different segments with one anchor that one task sorts; beyond, their windows are sorted over all tasks.
HOT = 1 << 13
#: Ids of several rows that are broadcast at most.
SHARED = 100000


def anchors(buf: np.ndarray, offs: np.ndarray):
    """Segments of all rows: first window, last window, anchor, and hashes of anchor and segment."""
    n, width = len(buf), LENGTH - GRAM + 1
    none = tuple(np.zeros(0, np.int64) for _ in range(3)) + tuple(np.zeros(0, np.uint64) for _ in range(2))
    if n < LENGTH:
        return none
    if n > SECTION + LENGTH and len(offs) == 2:  # a very long row goes section by section, whose segments end where it ends
        parts = [anchors(part := buf[lo : lo + SECTION + LENGTH - 1], np.array([0, len(part)])) for lo in range(0, n - LENGTH + 1, SECTION)]
        shift = np.repeat(np.arange(len(parts)) * SECTION, [len(x[0]) for x in parts])
        first, ends, a, g, h = (np.concatenate(x) for x in zip(*parts))
        return first + shift, ends + shift, a + shift, g, h
    prefix = kernels.prefix_sums(buf)
    at = np.arange(n - GRAM + 1)
    grams = kernels.mix(kernels.span_hash(prefix, at, at + GRAM))
    low = np.uint64((1 << 24) - 1)
    best = grams & ~low | at.astype(np.uint64)
    size = 1
    while size * 2 <= width:
        best = np.minimum(best[:-size], best[size:])
        size *= 2
    best = np.minimum(best[: n - LENGTH + 1], best[width - size : width - size + n - LENGTH + 1])
    anchor = (best & low).astype(np.int64)
    count = np.diff(offs)
    whole = np.flatnonzero(count >= LENGTH)
    ok = np.zeros(n + 1, np.int32)
    np.add.at(ok, offs[whole], 1)
    np.add.at(ok, offs[whole + 1] - LENGTH + 1, -1)
    ok = np.cumsum(ok[: n - LENGTH + 1]) > 0
    edge = np.zeros(n + 1, bool)
    edge[offs] = True
    new = ok.copy()
    new[1:] &= (anchor[1:] != anchor[:-1]) | ~ok[:-1] | edge[1 : n - LENGTH + 1]
    first = np.flatnonzero(new)
    if not len(first):
        return none
    ends = np.flatnonzero(ok & np.concatenate([new[1:] | ~ok[1:], [True]]))
    a = anchor[first]
    g = kernels.mix(grams[a] ^ np.uint64(0x5851F42D4C957F2D))
    h = kernels.span_hash(prefix, first, ends + LENGTH) + kernels.STEPS[0] * (a - first).astype(np.uint64) + kernels.STEPS[1] * (ends - first).astype(np.uint64)
    return first, ends, a, g, kernels.mix(h)


def segments(docs: DataFrame) -> DataFrame:
    def run(batches):
        for b in batches:
            ids, twin = (b.column(i).to_numpy(zero_copy_only=False) for i in range(2))
            for lo, hi, buf, offs in chunks(b.column(2), 1 << 20):
                first, ends, _, g, h = anchors(buf, offs)
                row = np.searchsorted(offs, first, "right") - 1
                yield pa.RecordBatch.from_arrays([pa.array(g.view(np.int64)), pa.array(h.view(np.int64)), pa.array(ids[lo + row]), pa.array(twin[lo + row]), pa.array((first - offs[row]).astype(np.int32)), pa.array((ends - first + 1).astype(np.int32))], names=["g", "h", "doc", "twin", "pos", "n"])

    return docs.mapInArrow(run, SEGMENTS)


SEGMENTS = "g long, h long, doc long, twin long, pos int, n int"
SCANNED = "part int, edge int, g long, h long, doc long, twin long, pos int, n int, again boolean, mixed boolean"


def scanned(rows: DataFrame) -> DataFrame:
    """Segments that are not alone with their anchor, as each sorted partition sees it.

    again: an earlier row has the same segment; mixed: the anchor has several segments; edge: 1 in the
    partition's first run of an anchor, 2 in its last. Rows with edge 3 and 4 are the partition's
    first and last row (n: rows), for settling runs that go on in the next partition.
    """

    def run(batches):
        held = [[] for _ in range(6)]
        for b in batches:
            for i in range(6):
                held[i].append(b.column(i).to_numpy(zero_copy_only=False))
        if not held[0]:
            return
        g, h, doc, twin, pos, n = (np.concatenate(x) for x in held)
        if not len(g):
            return
        new_g = np.concatenate([[True], g[1:] != g[:-1]])
        new_h = new_g | np.concatenate([[True], h[1:] != h[:-1]])
        run_g, run_h = np.cumsum(new_g) - 1, np.cumsum(new_h) - 1
        start_h = np.flatnonzero(new_h)
        again = (doc != doc[start_h][run_h]) | (twin != twin[start_h][run_h]) | (pos != pos[start_h][run_h])
        mixed = (np.bincount(run_g, new_h) > 1)[run_g]
        edge = np.where(run_g == 0, 1, np.where(run_g == run_g[-1], 2, 0))
        keep = np.flatnonzero(again | mixed | (edge > 0))
        part = TaskContext.get().partitionId()
        ends = np.array([0, len(g) - 1])
        at = np.concatenate([keep, ends])
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.full(len(at), part, np.int32)), pa.array(np.concatenate([edge[keep], [3, 4]]).astype(np.int32)), pa.array(g[at]), pa.array(h[at]), pa.array(doc[at]), pa.array(twin[at]), pa.array(pos[at]), pa.array(n[at]), pa.array(again[at]), pa.array(mixed[at])],
            names=["part", "edge", "g", "h", "doc", "twin", "pos", "n", "again", "mixed"],
        )

    keys = ["g", "h", "doc", "twin", "pos"]
    return rows.repartitionByRange(partitions(rows.sparkSession), *keys).sortWithinPartitions(*keys, "n").mapInArrow(run, SCANNED)


def settled(found: DataFrame) -> DataFrame:
    """``found`` with runs across partitions settled; the driver sees two rows for each partition."""
    spark = found.sparkSession
    ends = sorted(((r["part"], r["edge"]), r["g"], r["h"], r["mixed"]) for r in found.where("edge >= 3").collect())
    table, before = [], None
    firsts, lasts = ends[::2], ends[1::2]
    many: dict[int, bool] = {}  # anchors at borders: whether they have several segments
    seen: dict[int, int] = {}
    for first, last in zip(firsts, lasts):
        for _, g, h, mixed in (first, last):
            many[g] = many.get(g, False) or mixed or seen.setdefault(g, h) != h
    for ((part, _), g, h, _), last in zip(firsts, lasts):
        table.append((part, many[g], many[last[1]], before is not None and before == (g, h), h))
        before = last[1], last[2]
    border = F.broadcast(spark.createDataFrame(table, "part int, first_mixed boolean, last_mixed boolean, goes_on boolean, first_h long"))
    rows = found.where("edge < 3").join(border, "part")
    again = F.col("again") | ((F.col("edge") == 1) & F.col("goes_on") & (F.col("h") == F.col("first_h")))
    mixed = F.when(F.col("edge") == 1, F.col("first_mixed")).when(F.col("edge") == 2, F.col("last_mixed")).otherwise(F.col("mixed"))
    return rows.select("g", "doc", "twin", "pos", "n", again.alias("again"), mixed.alias("mixed")).where("again or mixed")


def pieces(packed: DataFrame, firsts: DataFrame) -> DataFrame:
    """Bytes of first occurrences, dealt by anchor and the 40 bytes on one side of it: (k, doc, twin, pos, body)."""
    def run(batches):
        import zstandard

        z = zstandard.ZstdDecompressor()
        for b in batches:
            out = []
            for doc, twin, body, starts in zip(*(b.column(i).to_pylist() for i in range(4))):
                raw = z.decompress(body)
                buf = np.frombuffer(raw, np.uint8)
                first, ends, a, _, _ = anchors(buf, np.array([0, len(buf)]))
                prefix = kernels.prefix_sums(buf)
                at = np.searchsorted(first, np.array(sorted(starts)))
                first, ends, a = first[at], ends[at], a[at]
                split = np.clip(a - SIDE + 1, first, ends + 1)  # windows before it hold 40 bytes left of the anchor, the others 40 right
                left = kernels.mix(kernels.span_hash(prefix, np.maximum(a - SIDE, 0), a + GRAM))
                right = kernels.mix(kernels.span_hash(prefix, a, np.minimum(a + GRAM + SIDE, len(buf))) + np.uint64(1))
                for lo, hi, k in ((first, split, left), (split, ends + 1, right)):
                    for i in np.flatnonzero(hi > lo).tolist():
                        out.append((int(k[i].astype(np.int64)), doc, twin, int(lo[i]), raw[lo[i] : hi[i] + LENGTH - 1]))
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.int64()), pa.array([r[1] for r in out], pa.int64()), pa.array([r[2] for r in out], pa.int64()), pa.array([r[3] for r in out], pa.int32()), pa.array([r[4] for r in out], pa.binary())], names=["k", "doc", "twin", "pos", "body"])

    return starting(packed, firsts).mapInArrow(run, "k long, doc long, twin long, pos int, body binary")


def starting(packed: DataFrame, firsts: DataFrame) -> DataFrame:
    """(key, twin, body, starts): the texts that hold segments, and where these begin."""
    lists = firsts.groupBy(F.col("doc").alias("key"), "twin").agg(F.collect_set("pos").alias("starts"))
    return packed.join(lists, ["key", "twin"]).select("key", "twin", "body", "starts")


def windows(packed: DataFrame, firsts: DataFrame) -> DataFrame:
    """The windows of segments one by one, as rows that ``scanned`` takes: two hashes of the LENGTH bytes, id, start, 1."""

    def run(batches):
        import zstandard

        z = zstandard.ZstdDecompressor()
        for b in batches:
            for doc, twin, body, starts in zip(*(b.column(i).to_pylist() for i in range(4))):
                buf = np.frombuffer(z.decompress(body), np.uint8)
                first, ends, *_ = anchors(buf, np.array([0, len(buf)]))
                at = np.searchsorted(first, np.array(sorted(starts)))
                size = ends[at] - first[at] + 1
                pos = np.repeat(first[at] - np.cumsum(size) + size, size) + np.arange(size.sum())
                prefix = kernels.prefix_sums(buf)
                half = kernels.mix(kernels.span_hash(prefix, pos, pos + LENGTH // 2))
                g, h = half * kernels.STEPS[2], kernels.mix(kernels.span_hash(prefix, pos + LENGTH // 2, pos + LENGTH)) + half
                yield pa.RecordBatch.from_arrays([pa.array(g.view(np.int64)), pa.array(h.view(np.int64)), pa.array(np.full(len(pos), doc)), pa.array(np.full(len(pos), twin)), pa.array(pos.astype(np.int32)), pa.array(np.ones(len(pos), np.int32))], names=["g", "h", "doc", "twin", "pos", "n"])

    return starting(packed, firsts).mapInArrow(run, SEGMENTS)


def buckets(buf: np.ndarray) -> np.ndarray:
    """Bucket of the LENGTH-byte suffix at each position (positions too near the end are of no use)."""
    n = len(buf)
    word = np.zeros(n, np.uint64)
    for i in range(8):
        word[: n - i] |= buf[i:].astype(np.uint64) << np.uint64(56 - 8 * i)
    ids = np.unique(word, return_inverse=True)[1].astype(np.int64)
    for step in (8, 16, 32, LENGTH - 64):
        shared = np.bincount(ids)[ids] > 1
        act = np.flatnonzero(shared[: n - step])
        if not len(act):
            break
        _, fresh = np.unique(ids[act] << 32 | ids[act + step], return_inverse=True)
        base = int(ids.max()) + 1
        ids = ids.copy()
        ids[act] = base + fresh
        if base > 1 << 30:
            ids = np.unique(ids, return_inverse=True)[1]
    return ids


def refined(dealt: DataFrame) -> DataFrame:
    """Runs of windows (doc, twin, pos, n) of these pieces that occur earlier among them."""

    def solve(rows):
        doc, twin, pos, body = zip(*rows)
        size = np.array([len(x) for x in body])
        start = np.concatenate([[0], np.cumsum(size)])
        buf = np.frombuffer(b"".join(body), np.uint8)
        ids = buckets(buf)
        windows = size - LENGTH + 1
        at = np.repeat(start[:-1], windows) + np.arange(windows.sum()) - np.repeat(np.cumsum(windows) - windows, windows)
        row = np.repeat(np.arange(len(size)), windows)
        d, u, p, b = np.array(doc)[row], np.array(twin)[row], np.array(pos)[row] + at - start[:-1][row], ids[at]
        order = np.lexsort((p, u, d, b))
        b, d, u, p = b[order], d[order], u[order], p[order]
        new = np.concatenate([[True], b[1:] != b[:-1]])
        head = np.flatnonzero(new)[np.cumsum(new) - 1]
        hit = np.flatnonzero((d != d[head]) | (u != u[head]) | (p != p[head]))
        if not len(hit):
            return None
        d, u, p = d[hit], u[hit], p[hit]
        order = np.lexsort((p, u, d))
        d, u, p = d[order], u[order], p[order]
        new = np.flatnonzero(np.concatenate([[True], (d[1:] != d[:-1]) | (u[1:] != u[:-1]) | (p[1:] > p[:-1] + 1)]))
        ends = np.append(new[1:], len(p)) - 1
        return pa.RecordBatch.from_arrays([pa.array(d[new]), pa.array(u[new]), pa.array(p[new].astype(np.int32)), pa.array((p[ends] - p[new] + 1).astype(np.int32))], names=["doc", "twin", "pos", "n"])

    def run(batches):
        held, group, key, size = [], [], None, 0
        for b in batches:
            for k, doc, twin, pos, body in zip(*(b.column(i).to_pylist() for i in range(5))):
                if k != key:
                    if len(group) > 1:
                        held += group
                        size += sum(len(x[3]) for x in group)
                    if size > BATCH and (out := solve(held)) is not None:
                        yield out
                    if size > BATCH:
                        held, size = [], 0
                    group, key = [], k
                group.append((doc, twin, pos, body))
        held += group if len(group) > 1 else []
        if held and (out := solve(held)) is not None:
            yield out

    return dealt.repartition(partitions(dealt.sparkSession), "k").sortWithinPartitions("k").mapInArrow(run, "doc long, twin long, pos int, n int")


def removed(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The texts (key, twin, doc_id, packed body) and, by key and twin, their runs of repeated windows (pos, n).

    ``twin`` is 0, but a hash of the text for ids that several rows have.
    """
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST)).alias("key"), F.col("doc_id").cast("long").alias("doc_id"), as_text().cast("binary").alias("text"))
    shared = materialize(rows.groupBy("key").agg(F.count("*").alias("m")).where("m > 1").select("key", F.lit(True).alias("many")))
    if shared.limit(1).count():
        few = shared.limit(SHARED + 1).count() <= SHARED
        rows = rows.join(F.broadcast(shared) if few else shared, "key", "left").withColumn("twin", F.when(F.col("many"), F.xxhash64("text")).otherwise(F.lit(0).cast("long"))).select("key", "twin", "doc_id", "text")
    else:
        rows = rows.select("key", F.lit(0).cast("long").alias("twin"), "doc_id", "text")

    def pack(batches):
        import zstandard

        for b in batches:
            z = zstandard.ZstdCompressor(level=3)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array([z.compress(t.as_buffer().to_pybytes()) for t in b.column(3)], pa.binary())], names=["key", "twin", "doc_id", "body"])

    packed = rows.mapInArrow(pack, "key long, twin long, doc_id long, body binary")
    found = materialize(scanned(segments(rows.select("key", "twin", "text"))))
    marks = settled(found)
    firsts, runs = marks.where("not again").select("g", "doc", "twin", "pos"), marks.where("again").select("doc", "twin", "pos", "n")
    hot = materialize(firsts.groupBy("g").agg(F.count("*").alias("m")).where(F.col("m") > HOT).select("g"))
    if hot.limit(1).count():
        each = materialize(scanned(windows(packed, firsts.join(hot, "g", "left_semi").select("doc", "twin", "pos"))))
        runs = runs.unionByName(settled(each).where("again").select("doc", "twin", "pos", "n"))
        firsts = firsts.join(hot, "g", "left_anti")
    return packed, runs.unionByName(refined(pieces(packed, firsts.select("doc", "twin", "pos"))))


def keep(text: bytes, runs: list[tuple[int, int]]) -> tuple[bytes, int, int]:
    """What is left of a text, the number of removed bytes and of maximal removed runs."""
    if not runs:
        return text, 0, 0
    cover = np.zeros(len(text) + 1, np.int32)
    pos, n = np.array([r[0] for r in runs]), np.array([r[1] for r in runs])
    np.add.at(cover, pos, 1)
    np.add.at(cover, pos + n - 1 + LENGTH, -1)
    gone = np.cumsum(cover[:-1]) > 0
    spans = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
    return np.frombuffer(text, np.uint8)[~gone].tobytes(), int(gone.sum()), spans


def deduplicated(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans and the bytes that stay."""
    packed, runs = removed(docs)
    lists = runs.groupBy(F.col("doc").alias("key"), "twin").agg(F.collect_list(F.struct("pos", "n")).alias("runs"))

    def run(batches):
        import zstandard

        z = zstandard.ZstdDecompressor()
        for b in batches:
            text = [z.decompress(x) for x in b.column(1).to_pylist()]
            got = [keep(t, [(r["pos"], r["n"]) for r in runs or ()]) for t, runs in zip(text, b.column(2).to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t) for t in text], pa.int64()), pa.array([g[1] for g in got], pa.int64()), pa.array([g[2] for g in got], pa.int64()), pa.array([g[0] for g in got], pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])

    joined = packed.join(lists, ["key", "twin"], "left").select("doc_id", "body", "runs")
    return joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")


def digest(docs: DataFrame) -> DataFrame:
    rows = deduplicated(docs)
    return rows.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
