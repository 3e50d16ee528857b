"""N-gram Jaccard join with a count-vector R-tree.

A document is its set of distinct five-word shingles. Two link when 100 * |A and B| >= 75 * |A or B|.
The join is exact:

1. Equal sets stand for one another. Shingles are ordered by a coarse frequency (a table of fixed
   size over all documents) and hash; linked sets share one of their first n - ceil(0.75 n) + 1.
   These prefixes are dealt by shingle, packed in blocks; a hot shingle's rows are dealt over tasks.
2. In a group that shares a prefix shingle, sizes and positions bound the overlap. Small groups give
   their surviving pairs; a large one gives a star around leaders of every size, fewer pairs than members.
3. A pair's overlap is bounded by the summed minima of its count vectors (shingles hashed into
   groups). Only texts of pairs whose bound suffices are moved, and their sets compared.
4. Large groups that still hold several components are joined by an R-tree over the count vectors,
   packed by component and size: a node is entered only if the minima against its greatest counts
   reach the needed overlap and it holds another component. Groups of more than ``CELL`` members are
   dealt in cells, every two of which meet in one task. What survives is verified as in 3; cells
   with many survivors are settled in place on their sets, joining components as links are found.
   A set of documents that shares many shingles is one group.

Components are then contracted in Spark; nothing about single documents reaches the driver.

Null texts and texts without words have an empty set and link with nothing. Very long texts are one set
like any other. Columns besides doc_id and text, whatever their names, are not read (``keep_one`` returns them as they are). Fewer than five words
count as one shingle. Rows that share an id are one document whose links are those of all its rows
(its number of shingles is then each row's own). Rows with a null id take no part; they come back
with a null component. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .components import components
from .runtime import as_text, batches_of, chunks, discard, lean, materialize, partitions

WORDS, OVER, UNDER = 5, 75, 100
SKETCH_BITS, SKETCH_CHUNK = 17, 1024
LARGE, COARSE, GROUPS, FAN = 48, 64, 256, 16
FULL, PAIR_BATCH, CROWD = 255, 256, 4
#: Rows of a hot shingle beyond the common that one task takes; members of a group that one task compares.
SPLIT, CELL = 1 << 20, 1 << 12
#: Bits of the filter before texts are moved, and places that a set has in it.
FILTER_BITS, FILTER_CHUNK, FILTER_PLACES = 1 << 25, 1 << 19, 2
#: Columns of a packed prefix row: shingle, set, size, place, whether the shingle's rows are dealt over several tasks.
ROW = (("t", "<u8"), ("s", "<i8"), ("n", "<u4"), ("p", "<u4"), ("hot", "u1"))


def sets(texts: pa.Array, k: int = WORDS):
    """Row number and sorted distinct shingles of every text that has words."""
    for lo, _, buf, offs in chunks(texts):
        _, _, hashes, woff = kernels.words(buf, offs)
        x, soff = kernels.shingles(hashes, woff, k)
        for r in np.flatnonzero(np.diff(soff)).tolist():
            yield lo + r, kernels.distinct(x[soff[r] : soff[r + 1]])


def set_id(s: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(s.tobytes(), len(s)) - (1 << 63)


def need(a, b, over: int = OVER, under: int = UNDER):
    """Least overlap that links sets of sizes ``a`` and ``b``."""
    return -(-over * (a + b) // (over + under))


def surveyed(docs: DataFrame, k: int) -> DataFrame:
    """Per document its set's id, size and count vector (chunk null); per task the shingle counts by sketch bucket."""

    def run(batches):
        counts = np.zeros(1 << SKETCH_BITS, np.int64)
        for b in batches:
            sid, n = [None] * b.num_rows, np.zeros(b.num_rows, np.int64)
            v, coarse = [None] * b.num_rows, [None] * b.num_rows
            for r, s in sets(b.column(1), k):
                sid[r], n[r] = set_id(s), len(s)
                v[r], coarse[r] = vector(s, groups_of(len(s))).tobytes(), vector(s, COARSE).tobytes()
                np.add.at(counts, (s >> np.uint64(40)).astype(np.int64) & (1 << SKETCH_BITS) - 1, 1)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sid, pa.int64()), pa.array(n), pa.nulls(b.num_rows, pa.int32()), pa.array(v, pa.binary()), pa.array(coarse, pa.binary())], names=["doc_id", "sid", "n", "chunk", "counts", "coarse"])
        m = (1 << SKETCH_BITS) // SKETCH_CHUNK  # rows of fixed size
        yield pa.RecordBatch.from_arrays([pa.nulls(m, pa.int64()), pa.nulls(m, pa.int64()), pa.nulls(m, pa.int64()), pa.array(range(m), pa.int32()), pa.array([c.tobytes() for c in counts.reshape(m, -1)], pa.binary()), pa.nulls(m, pa.binary())], names=["doc_id", "sid", "n", "chunk", "counts", "coarse"])

    return docs.mapInArrow(lean(run), "doc_id long, sid long, n long, chunk int, counts binary, coarse binary")


def levels(survey: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Per sketch bucket: frequency level (0 for what chance explains, then powers of two of the mean) and tasks that share its hot shingles."""

    def add(batches):
        total: dict[int, np.ndarray] = {}
        for b in batches:
            for i, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                total[i] = total.get(i, 0) + np.frombuffer(c, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([c.tobytes() for c in total.values()], pa.binary())], names=["chunk", "counts"])

    m = (1 << SKETCH_BITS) // SKETCH_CHUNK
    counts = np.zeros((m, SKETCH_CHUNK), np.int64)
    parts = survey.where("chunk is not null").select("chunk", "counts").repartition(min(m, partitions(survey.sparkSession)), "chunk").mapInArrow(lean(add), "chunk int, counts binary")
    for r in parts.collect():  # m rows of fixed size
        counts[r["chunk"]] = np.frombuffer(r["counts"], np.int64)
    counts = counts.ravel()
    mean = counts.mean()
    hot = counts > mean + 8 * np.sqrt(mean) + 8
    level = np.where(hot, 1 + np.log2(np.maximum(counts, 1) / max(mean, 1)).clip(0, 60), 0).astype(np.uint8)
    return level, np.where(hot, 1 + (counts - mean).clip(0) // SPLIT, 1).astype(np.uint64)


def prefixes(docs: DataFrame, level: np.ndarray, share: np.ndarray, k: int) -> DataFrame:
    """Blocks (part, rows): the prefix shingles of each part as packed rows. A hot shingle's rows are dealt over several parts by set."""
    n_parts = partitions(docs.sparkSession)
    kind = np.dtype(list(ROW))

    def run(batches):
        import zstandard

        z = zstandard.ZstdCompressor(level=1)
        seen: set[int] = set()
        held, size = [], 0

        def flush():
            rows = np.concatenate(held)
            parts = share[(rows["t"] >> np.uint64(40)).astype(np.int64) & (1 << SKETCH_BITS) - 1]
            rows["hot"] = parts > 1
            salt = kernels.mix(rows["s"].view(np.uint64) ^ rows["t"]) % parts
            part = ((rows["t"] >> np.uint64(3)) + salt) % np.uint64(n_parts)
            order = np.argsort(part, kind="stable")
            rows, part = rows[order], part[order]
            cut = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1], [True]]))
            return pa.RecordBatch.from_arrays([pa.array(part[cut[:-1]].astype(np.int32)), pa.array([z.compress(b"".join(rows[c][a:b].tobytes() for c, _ in ROW)) for a, b in zip(cut, cut[1:])], pa.binary())], names=["part", "rows"])

        for b in batches:
            for _, s in sets(b.column(1), k):
                sid = set_id(s)
                if sid in seen:
                    continue
                if len(seen) < 1 << 20:
                    seen.add(sid)
                n = len(s)
                many = n - -(-OVER * n // UNDER) + 1
                lv = level[(s >> np.uint64(40)).astype(np.int64) & (1 << SKETCH_BITS) - 1]
                first = s[:many] if not lv[: many].any() else s[np.argsort(lv, kind="stable")[:many]]
                row = np.empty(many, kind)
                row["t"], row["s"], row["n"], row["p"] = first, sid, n, np.arange(many)
                held.append(row)
                size += many
                if size > 1 << 20:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    return docs.mapInArrow(lean(run), "part int, rows binary")


def stars(t, n):
    """Leader of each row, by places: rows of one shingle lie in order of size, and a leader's rows are those its size allows."""
    at, start = np.arange(len(t)), np.append(True, t[1:] != t[:-1])[: len(t)]
    while True:  # a round for each size band
        lead = np.maximum.accumulate(np.where(start, at, 0))
        over = OVER * n > UNDER * n[lead]
        new = over & ~start & ~np.append(False, over[:-1] & (lead[1:] == lead[:-1]))[: len(t)]
        if not new.any():
            return lead
        start |= new


def leaf_pairs(t, n):
    """Places (i, j) of rows of one shingle that lie at most ``LARGE`` apart and whose sizes allow a link."""
    out = [np.zeros((2, 0), np.int64)]
    for d in range(1, LARGE):
        i = np.flatnonzero(t[d:] == t[:-d])
        if not len(i):
            break
        out.append(np.stack([i, i + d])[:, UNDER * n[i] >= OVER * n[i + d]])
    return np.concatenate(out, axis=1)


def candidates(blocks: DataFrame) -> DataFrame:
    """Rows of kind 0: pairs (a, b) to verify; all of a group of up to ``LARGE`` members that shares a shingle (no more than
    ``LARGE`` for a member), a star for a larger one. Rows of kind 1: members a (size n) of a larger group t, once for all
    shingles that the same members share.
    """
    kind = np.dtype(list(ROW))
    names = ["kind", "a", "b", "t", "n"]

    def groups(rows):
        rows = rows[np.lexsort((rows["s"], rows["n"], rows["t"]))]
        t, s = rows["t"], rows["s"]
        rows = rows[np.concatenate([[True], (t[1:] != t[:-1]) | (s[1:] != s[:-1])])]
        t, s, n, p = rows["t"], rows["s"], rows["n"].astype(np.int64), rows["p"].astype(np.int64)
        start = np.flatnonzero(np.concatenate([[True], t[1:] != t[:-1]])) if len(t) else np.zeros(0, np.int64)
        size, hot = np.diff(np.append(start, len(t))), rows["hot"][start] > 0
        small = np.flatnonzero(np.repeat(size <= LARGE, size))
        wide = np.flatnonzero(np.repeat(size > LARGE, size))
        lead = stars(t[wide], n[wide])
        far = np.flatnonzero(lead != np.arange(len(wide)))
        i, j = np.concatenate([small[leaf_pairs(t[small], n[small])], np.stack([wide[lead[far]], wide[far]])], axis=1)
        ok = np.minimum(n[i] - p[i], n[j] - p[j]) >= need(n[i], n[j])
        pairs = np.stack([s[i[ok]], s[j[ok]]])
        swap = pairs[0] > pairs[1]
        pairs = np.unique(np.where(swap, pairs[::-1], pairs), axis=1) if pairs.size else pairs
        m, zero = pairs.shape[1], np.zeros(pairs.shape[1], np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(np.zeros(m, np.int32)), pa.array(pairs[0]), pa.array(pairs[1]), pa.array(zero), pa.array(zero)], names=names)
        # a group is named by its members, or by its shingle if this task holds a part of it only
        name = np.where(hot, t[start], np.add.reduceat(kernels.mix(s.view(np.uint64)), start) if len(start) else t[start])
        use = np.flatnonzero(hot | (size > LARGE))
        use = use[np.unique(name[use], return_index=True)[1]]
        m = int(size[use].sum())
        at = np.repeat(start[use] - np.cumsum(size[use]) + size[use], size[use]) + np.arange(m)
        yield pa.RecordBatch.from_arrays([pa.array(np.ones(m, np.int32)), pa.array(s[at]), pa.array(s[at]), pa.array(np.repeat(name[use], size[use]).view(np.int64)), pa.array(n[at])], names=names)

    def unpack(raw):
        n = len(raw) // kind.itemsize
        out, at = np.empty(n, kind), 0
        for name, code in ROW:
            width = np.dtype(code).itemsize
            out[name] = np.frombuffer(raw, code, n, at)
            at += n * width
        return out

    def run(batches):
        import zstandard

        z = zstandard.ZstdDecompressor()
        part, held = None, []
        for b in batches:
            for i, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                if i != part and held:
                    yield from groups(np.concatenate(held))
                    held = []
                part = i
                held.append(unpack(z.decompress(raw)))
        if held:
            yield from groups(np.concatenate(held))

    dealt = blocks.repartition(partitions(blocks.sparkSession), "part").sortWithinPartitions("part")
    return dealt.mapInArrow(lean(run), "kind int, a long, b long, t long, n long")


def groups_of(n: int) -> int:
    """Groups of a set of n shingles: about as many as shingles, a power of two from GROUPS on."""
    return min(max(GROUPS, 1 << max(0, int(n) - 1).bit_length()), GROUPS << 6)


def vector(s: np.ndarray, groups: int) -> np.ndarray:
    """How many shingles of a set fall in each group; FULL stands for any number from there on."""
    counts = np.bincount((s >> np.uint64(20)).astype(np.int64) % groups, minlength=groups)
    return np.minimum(counts, FULL).astype(np.uint8)


def overlap_bound(u: np.ndarray, v: np.ndarray) -> int:
    """Summed minima of two count vectors, the longer one folded to the length of the other; no bound if a group is full."""
    if u.max() == FULL or v.max() == FULL:
        return 1 << 40
    if len(u) < len(v):
        u, v = v, u
    if len(u) > len(v):
        u = u.reshape(-1, len(v)).sum(axis=0)
    return int(np.minimum(u, v).sum())


def bounded(pairs: DataFrame, vectors: DataFrame, of: str = "v") -> DataFrame:
    """The pairs whose count vectors' summed minima reach the overlap needed. ``vectors``: (sid, n, v).

    Pairs with a full group are kept for verification.
    """

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            n, m = (b.column(i).to_numpy().astype(np.int64) for i in (2, 3))
            both = zip(b.column(4).to_pylist(), b.column(5).to_pylist())
            ok = np.array([overlap_bound(np.frombuffer(u, np.uint8), np.frombuffer(v, np.uint8)) for u, v in both]) >= need(n, m)
            at = pa.array(np.flatnonzero(ok))
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at)], names=["a", "b"])

    side = lambda c, n, v: vectors.select(F.col("sid").alias(c), F.col("n").alias(n), F.col(of).alias(v))
    both = pairs.hint("merge").join(side("a", "na", "va"), "a").hint("merge").join(side("b", "nb", "vb"), "b")
    return both.select("a", "b", "na", "nb", "va", "vb").mapInArrow(lean(run), "a long, b long")


def places(sid: np.ndarray) -> np.ndarray:
    """Bits of sets in the filter."""
    x = kernels.mix(sid.astype(np.int64).view(np.uint64))
    return np.concatenate([x >> np.uint64(32 * i) & np.uint64(FILTER_BITS - 1) for i in range(FILTER_PLACES)]).astype(np.int64)


def filter_of(wanted: DataFrame) -> np.ndarray:
    """A Bloom filter of fixed size of the wanted sets; what reaches the driver is this size whatever their number."""

    def mark(batches):
        bits = np.zeros(FILTER_BITS, bool)
        for b in batches:
            bits[places(b.column(0).to_numpy())] = True
        rows = np.packbits(bits).reshape(-1, FILTER_CHUNK)
        some = np.flatnonzero(rows.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array([rows[i].tobytes() for i in some], pa.binary())], names=["chunk", "bits"])

    def add(batches):
        total: dict[int, np.ndarray] = {}
        for b in batches:
            for i, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                total[i] = total.get(i, 0) | np.frombuffer(x, np.uint8)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([x.tobytes() for x in total.values()], pa.binary())], names=["chunk", "bits"])

    rows = FILTER_BITS // 8 // FILTER_CHUNK
    bits = np.zeros((rows, FILTER_CHUNK), np.uint8)
    for r in wanted.select("sid").mapInArrow(lean(mark), "chunk int, bits binary").repartition(rows, "chunk").mapInArrow(lean(add), "chunk int, bits binary").collect():
        bits[r["chunk"]] = np.frombuffer(r["bits"], np.uint8)
    return bits.ravel()


def payloads(docs: DataFrame, wanted: DataFrame, k: int) -> DataFrame:
    """(sid, body) of the wanted sets: the packed text, once for each set. The filter spares most others the way; the join is exact."""
    bits = filter_of(wanted)

    def pack(batches):
        import zstandard

        for b in batches:
            z = zstandard.ZstdCompressor(level=3)
            texts = b.column(1)
            found = [(r, set_id(s)) for r, s in sets(texts, k)]
            at = places(np.array([i for _, i in found], np.int64)).reshape(FILTER_PLACES, -1)
            ok = (bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).all(axis=0)
            found = [found[i] for i in np.flatnonzero(ok)]
            yield pa.RecordBatch.from_arrays([pa.array([i for _, i in found], pa.int64()), pa.array([z.compress(texts[r].as_buffer().to_pybytes()) for r, _ in found], pa.binary())], names=["sid", "body"])

    packed = docs.mapInArrow(lean(pack), "sid long, body binary")
    return packed.hint("merge").join(wanted, "sid", "left_semi").dropDuplicates(["sid"])


def shingles_of(body: bytes, k: int) -> np.ndarray:
    import zstandard

    text = zstandard.ZstdDecompressor().decompress(body)
    return next(sets(pa.array([text], pa.binary()), k))[1]


def verified(pairs: DataFrame, packed: DataFrame, k: int) -> DataFrame:
    """The pairs (a, b) that link, judged on their whole sets."""

    def run(batches):
        kept: dict[int, np.ndarray] = {}

        def of(sid, body):
            if sid not in kept:
                if len(kept) > 256:
                    kept.clear()
                kept[sid] = shingles_of(body, k)
            return kept[sid]

        for batch in batches:
            a, b = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            good = []
            for i, (x, y) in enumerate(zip(a, b)):
                s, t = of(x, batch.column(2)[i].as_py()), of(y, batch.column(3)[i].as_py())
                if len(np.intersect1d(s, t, assume_unique=True)) >= need(len(s), len(t)):
                    good.append(i)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(good, pa.int32())), batch.column(1).take(pa.array(good, pa.int32()))], names=["a", "b"])

    left = packed.select(F.col("sid").alias("a"), F.col("body").alias("x"))
    right = packed.select(F.col("sid").alias("b"), F.col("body").alias("y"))
    return pairs.hint("merge").join(left, "a").hint("merge").join(right, "b").select("a", "b", "x", "y").mapInArrow(lean(run), "a long, b long")


class CountTree:
    """An R-tree over count vectors, packed in the order given: leaves of ``FAN`` points, nodes of ``FAN`` leaves."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray, marks: np.ndarray):
        self.points, self.sizes, self.marks = points, sizes, marks
        at = np.arange(0, len(points), FAN)
        self.leaves = self._level(np.maximum.reduceat(points, at), np.minimum.reduceat(sizes, at), np.maximum.reduceat(sizes, at), np.minimum.reduceat(marks, at), np.maximum.reduceat(marks, at))
        top, low, high, first, last = self.leaves
        at = np.arange(0, len(low), FAN)
        self.nodes = self._level(np.maximum.reduceat(top, at), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at), np.minimum.reduceat(first, at), np.maximum.reduceat(last, at))

    @staticmethod
    def _level(*parts):
        return parts

    @staticmethod
    def _open(level, at, q, n, mark):
        top, low, high, first, last = (x[at] for x in level)
        ok = (UNDER * high >= OVER * n) & (OVER * low <= UNDER * n) & ~((first == mark) & (last == mark))
        at = at[ok]
        return at[np.minimum(top[ok], q).sum(axis=1) >= need(n, np.maximum(low[ok], -(-OVER * n // UNDER)))]

    def near(self, q: np.ndarray, n: int, mark: int) -> np.ndarray:
        """Points of other marks whose bounds reach the overlap needed."""
        at = self._open(self.nodes, np.arange(len(self.nodes[1])), q, n, mark)
        at = (at[:, None] * FAN + np.arange(FAN)).ravel()
        at = self._open(self.leaves, at[at < len(self.leaves[1])], q, n, mark)
        at = (at[:, None] * FAN + np.arange(FAN)).ravel()
        at = at[at < len(self.points)]
        m = self.sizes[at]
        ok = (self.marks[at] != mark) & (UNDER * m >= OVER * n) & (OVER * m <= UNDER * n)
        at, m = at[ok], m[ok]
        return at[np.minimum(self.points[at], q).sum(axis=1) >= need(n, m)]


def folded(v: bytes) -> np.ndarray:
    """A count vector at GROUPS groups, full groups as numbers that bound nothing."""
    u = np.frombuffer(v, np.uint8)
    if u.max() == FULL:
        return np.full(GROUPS, 1 << 30)
    return u.reshape(-1, GROUPS).sum(axis=0)


def _grouped(rows: DataFrame, solve, width: int) -> DataFrame:
    """``solve`` on the rows (group, two cells, then others) of each task's group, one at a time; it gives (t, i, j, a, b) rows."""

    def run(batches):
        key, held = None, []
        names = ["t", "i", "j", "a", "b"]

        def table(found):
            return pa.RecordBatch.from_arrays([*(pa.array([key[c]] * len(found), pa.int64()) for c in range(3)), *(pa.array([f and int(f[c]) for f in found], pa.int64()) for c in range(2))], names=names)

        for batch in batches:
            for t, i, j, *row in zip(*(batch.column(c).to_pylist() for c in range(width))):
                if (t, i, j) != key and held:
                    yield table(solve(held))
                    held = []
                key = t, i, j
                held.append(row)
        if held:
            yield table(solve(held))

    dealt = rows.repartition(partitions(rows.sparkSession), "t", "i", "j").sortWithinPartitions("t", "i", "j")
    return dealt.mapInArrow(lean(run), "t long, i long, j long, a long, b long")


def mixed_members(members: DataFrame, roots: DataFrame) -> DataFrame:
    """Members (t, i, j, c, n, a, own) of the groups that hold several components; c is the component.

    Members of a group fall in cells of about ``CELL``, and every two cells meet in one task; own tells cell i from cell j.
    """
    marked = members.hint("merge").join(roots.select(F.col("node").alias("a"), "root"), "a", "left").withColumn("c", F.coalesce("root", "a"))
    mixed = marked.groupBy("t").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.count("*").alias("m")).where("lo <> hi")
    mixed = mixed.select("t", F.ceil(F.col("m") / CELL).alias("cells"))
    rows = marked.hint("merge").join(mixed, "t").withColumn("cell", F.pmod(F.xxhash64("a", "t"), "cells"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("cells") - 1)))
    return rows.select("t", F.least("cell", "other").alias("i"), F.greatest("cell", "other").alias("j"), "c", "n", "a", (F.col("cell") <= F.col("other")).alias("own"))


def meetings(tree: CountTree, own: np.ndarray):
    """(place, places of other marks that the tree leaves): each two once, those of different cells only if there are two."""
    two = not own.all()
    for i in range(len(own)):
        near = tree.near(tree.points[i], int(tree.sizes[i]), int(tree.marks[i]))
        yield i, near[own[near] & ~own[i]] if two else near[near > i]


def tree_pairs(mixed: DataFrame, vectors: DataFrame) -> DataFrame:
    """(t, i, j, a, b): pairs of different components that neither the tree nor the full vectors rule out.

    Cells with more than ``CROWD`` such pairs for each member give one row without a pair; they are left to ``crowd_links``.
    """

    def solve(held):
        c, n, s = (np.array([h[x] for h in held], np.int64) for x in range(3))
        if (c == c[0]).all():
            return []
        order = np.lexsort((s, n, c))
        c, n, s, own = c[order], n[order], s[order], np.array([h[3] for h in held])[order]
        v = [held[x][4] for x in order]
        tree = CountTree(np.stack([folded(x) for x in v]), n, c)
        full, found = [np.frombuffer(x, np.uint8) for x in v], []
        for x, near in meetings(tree, own):
            found += [(min(s[x], s[y]), max(s[x], s[y])) for y in near if overlap_bound(full[x], full[y]) >= need(n[x], n[y])]
            if len(found) > CROWD * len(s):
                return [None]
        return found

    rows = mixed.hint("merge").join(vectors.select(F.col("sid").alias("a"), "v"), "a").select("t", "i", "j", "c", "n", "a", "own", "v")
    return _grouped(rows, solve, 8)


def crowd_links(mixed: DataFrame, packed: DataFrame, k: int) -> DataFrame:
    """(t, i, j, a, b): links between components of crowded cells, compared in place, fewer than there are members.

    A link joins its two components there and then, and pairs of one component are not compared again,
    so near copies cost a few comparisons a member, not all pairs.
    """

    def solve(held):
        bags = [shingles_of(h[3], k) for h in held]
        mark, n, sid = np.array([h[0] for h in held], np.int64), np.array([len(x) for x in bags], np.int64), np.array([h[1] for h in held], np.int64)
        order = np.lexsort((sid, n, mark))
        bags, mark, n, sid, own = [bags[i] for i in order], mark[order], n[order], sid[order], np.array([h[2] for h in held])[order]
        tree = CountTree(np.stack([folded(vector(x, groups_of(len(x))).tobytes()) for x in bags]), n, mark)
        tops: dict[int, int] = {}

        def top(c):
            while tops.get(c, c) != c:
                c = tops[c]
            return c

        found = []
        for i, near in meetings(tree, own):
            for j in near:
                one, two = top(int(mark[i])), top(int(mark[j]))
                if one != two and len(np.intersect1d(bags[i], bags[j], assume_unique=True)) >= need(n[i], n[j]):
                    tops[max(one, two)] = min(one, two)
                    found.append((min(sid[i], sid[j]), max(sid[i], sid[j])))
        return found

    rows = mixed.hint("merge").join(packed.select(F.col("sid").alias("a"), "body"), "a").select("t", "i", "j", "c", "a", "own", "body")
    return _grouped(rows, solve, 7)


def linked(docs: DataFrame, k: int = WORDS) -> DataFrame:
    """Per row of ``docs``: doc_id, n_shingles, component_id (least doc_id reachable by links)."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text"))
    survey = materialize(surveyed(rows, k))
    found = materialize(candidates(prefixes(rows, *levels(survey), k)))
    some = found.select(F.col("a").alias("sid")).unionByName(found.select(F.col("b").alias("sid"))).distinct()
    vectors = survey.where("chunk is null and sid is not null").select("sid", "n", F.col("counts").alias("v"), "coarse")
    vectors = materialize(vectors.hint("merge").join(some, "sid", "left_semi").dropDuplicates(["sid"]))
    close = materialize(bounded(found.where("kind = 0").select("a", "b").distinct(), vectors, "coarse"))
    pairs = materialize(bounded(close, vectors))
    discard(close)

    def links_of(pairs):
        packed = materialize(payloads(rows, pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct(), k))
        with batches_of(docs.sparkSession, PAIR_BATCH):
            links = materialize(verified(pairs, packed, k))
        discard(pairs, packed)
        return links

    links = links_of(pairs)
    roots = materialize(components(links))
    members = materialize(found.where("kind = 1").select("t", "a", "n").distinct())
    mixed = materialize(mixed_members(members, roots))
    more = materialize(tree_pairs(mixed, vectors))
    discard(found, vectors, mixed)
    counts = more.agg(F.count("a").alias("pairs"), F.count_if(F.col("a").isNull()).alias("crowds")).first()
    if counts["pairs"]:
        links = links.unionByName(links_of(materialize(more.where("a is not null").select("a", "b").distinct())))
        discard(roots)
        roots = materialize(components(links))
    if counts["crowds"]:
        crowds = materialize(members.hint("merge").join(more.where("a is null").select("t"), "t", "left_semi"))
        packed = materialize(payloads(rows, crowds.select(F.col("a").alias("sid")).distinct(), k))
        # each member once, in the largest of its groups, which joins most of what can be joined; then the groups that are mixed still
        sizes = crowds.groupBy("t").agg(F.count("*").alias("m"))
        once = crowds.hint("merge").join(sizes, "t").groupBy("a", "n").agg(F.max_by("t", F.struct("m", "t")).alias("t"))
        for some in (once, crowds):
            again = materialize(mixed_members(some.select("t", "a", "n"), roots))
            if again.limit(1).count():
                with batches_of(docs.sparkSession, PAIR_BATCH):
                    links = links.unionByName(materialize(crowd_links(again, packed, k)).select("a", "b").distinct())
                discard(roots)
                roots = materialize(components(links))
            discard(again)
        discard(packed, crowds)
    discard(members, more)
    own = survey.where("chunk is null").select("doc_id", "sid", "n")
    named = own.where("sid is not null and doc_id is not null").join(roots.withColumnRenamed("node", "sid"), "sid", "left").select("doc_id", F.coalesce("root", "sid").alias("c"))
    # rows that share an id join their components
    shared = named.groupBy("doc_id").agg(F.min("c").alias("a"), F.max("c").alias("b")).where("a <> b").select("a", "b")
    shared = materialize(shared)
    if shared.limit(1).count():
        again = components(shared).select(F.col("node").alias("c"), F.col("root").alias("r"))
        named = named.join(again, "c", "left").select("doc_id", F.coalesce("r", "c").alias("c"))
    named = materialize(named.distinct())
    least = materialize(named.groupBy("c").agg(F.min("doc_id").alias("component_id")))
    of = named.join(least, "c").select(F.col("doc_id").alias("d"), "component_id")
    return own.join(of, own["doc_id"] == of["d"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, k: int = WORDS) -> DataFrame:
    """``docs`` with one row of each group: the one whose id is the least. Rows with a null id stay as they are."""
    heads = linked(docs, k).where("doc_id = component_id").select("doc_id").distinct()
    kept = docs.join(heads, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return kept.select(*docs.columns).unionByName(docs.where("doc_id is null"))
