"""Sets against all sets of near size. Each pair of cells meets in one task, and nothing is written for a pair that is not alike.

A set is written in some bytes a token: the commonest tokens have a code, of which differences are kept; other tokens stay 64-bit
hashes, or are left out and only counted if all that two sets share have codes. A cell holds sets of near size and is bounded by its tokens; whoever can be alike is sent to it once, cut into bounded shares.
Within a task candidates come from the first tokens (rarest of the cell first), bitmaps of parities bound how many tokens
differ, and what is left is counted token by token. No pair is lost.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Tokens with a code; tokens of a cell at most, shares of all tokens below that, and shares that probe one cell in a task.
CODES, CELL, SPREAD, SHARE = 1 << 18, 1 << 22, 12, 6
#: Sizes of sets are told apart by this many steps to each doubling.
STEPS = 8
#: Entries that are looked at together.
CHUNK = 1 << 18

PACKED = "common binary, rare binary"


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads every input bit over the word."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def small(batches, limit: int = 1 << 22):
    """The batches in slices of about ``limit`` bytes."""
    for b in batches:
        step = max(1, b.num_rows * limit // max(1, b.nbytes))
        yield from (b.slice(lo, step) for lo in range(0, b.num_rows, step))


def _binary(lengths: np.ndarray, data: np.ndarray) -> pa.Array:
    offs = np.concatenate(([0], np.cumsum(lengths))).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(lengths), [None, pa.py_buffer(offs.tobytes()), pa.py_buffer(data.tobytes())])


def _bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a binary column and the offsets of its rows in them."""
    column = column.cast(pa.large_binary())
    _, offs, data = column.buffers()
    offs = np.frombuffer(offs, np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data[offs[0] : offs[-1]], offs - offs[0]


def pack(row: np.ndarray, token: np.ndarray, n: int, hashes: np.ndarray, codes: np.ndarray) -> tuple[pa.Array, pa.Array]:
    """Two binary columns of ``n`` sets from their tokens' hashes; ``hashes`` is sorted, ``codes`` beside it."""
    at = np.minimum(np.searchsorted(hashes, token), max(0, len(hashes) - 1))
    known = hashes[at] == token if len(hashes) else np.zeros(len(token), bool)
    r, code = row[known], codes[at[known]].astype(np.int64) if len(hashes) else np.zeros(0, np.int64)
    order = np.argsort(r * CODES + code)
    r, code = r[order], code[order]
    step = np.diff(code, prepend=-1)
    first = np.diff(r, prepend=-1) != 0
    step[first] = code[first] + 1
    step -= 1
    many = 1 + (step >= 1 << 7) + (step >= 1 << 14)  # seven bits a byte, the high bit says that more follow
    at = np.cumsum(many) - many
    out = np.empty(int(many.sum()), np.uint8)
    for i in range(3):
        more = many > i
        out[at[more] + i] = (step[more] >> 7 * i & 127) | (many[more] > i + 1) << 7
    rest = ~known
    order = np.lexsort((token[rest], row[rest]))
    count = lambda x, w: np.bincount(x, w, n).astype(np.int64)
    return _binary(count(r, many), out), _binary(count(row[rest], None) * 8, token[rest][order].view(np.uint8))


def unpack(common: pa.Array, rare: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(row, token) of packed sets; codes are small numbers among the tokens."""
    buf, offs = _bytes(common)
    ends = np.flatnonzero(buf < 128)
    at = np.concatenate(([0], ends[:-1] + 1)) if len(ends) else ends
    step = buf[at].astype(np.int64) & 127
    for i in (1, 2):
        more = ends - at >= i
        step[more] += (buf[at[more] + i].astype(np.int64) & 127) << 7 * i
    total = np.cumsum(step + 1)
    first = np.searchsorted(at, offs)
    own = np.repeat(np.arange(len(common)), np.diff(first))
    code = (total - np.concatenate(([0], total))[first[own]] - 1).astype(np.uint64)
    data, offs = _bytes(rare)
    return np.concatenate((own, np.repeat(np.arange(len(rare)), np.diff(offs) // 8))), np.concatenate((code, np.frombuffer(data.tobytes(), np.uint64)))


def packed(sets: DataFrame) -> DataFrame:
    """``sets`` with (common, rare) instead of the hashes ``s`` of their tokens."""
    top = sets.select(F.explode("s").alias("t")).groupBy("t").agg(F.count("*").alias("n")).where("n > 1").orderBy(F.desc("n"), "t").limit(CODES)
    table = top.select("t").toArrow().column("t").to_numpy().astype(np.int64).view(np.uint64)
    codes = np.argsort(table).astype(np.int32)
    hashes, whole = table[codes], len(table) < CODES
    keep = [f for f in sets.schema.fields if f.name != "s"]

    def run(batches):
        for b in small(batches):
            s = b.column("s")
            row = np.repeat(np.arange(len(s)), np.diff(s.offsets.to_numpy()))
            token = s.flatten().to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            if whole:  # all other tokens are of one set, and shared with none
                at = np.minimum(np.searchsorted(hashes, token), max(0, len(hashes) - 1))
                shared = hashes[at] == token if len(hashes) else np.zeros(len(token), bool)
                row, token = row[shared], token[shared]
            yield pa.RecordBatch.from_arrays([*[b.column(f.name) for f in keep], *pack(row, token, len(s), hashes, codes)], names=[f.name for f in keep] + ["common", "rare"])

    return sets.mapInArrow(run, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in keep) + f", {PACKED}")


def plan(sizes: dict[int, int], least: float | None) -> list[tuple[int, ...]]:
    """Cells (lo, hi, down, up, base, splits, shares) from the tokens of each step of size: sets of steps lo to hi are held in ``splits``
    cells, sets of steps down to up come to each of them in ``shares`` tasks; tasks are numbered from base on."""
    total = sum(sizes.values())
    cap = max(1, min(CELL, max(total // SPREAD, 1 << 18)))
    steps, out, base, i = sorted(sizes), [], 0, 0
    while i < len(steps):
        j, own = i, sizes[steps[i]]
        while j + 1 < len(steps) and own + sizes[steps[j + 1]] <= cap:
            j += 1
            own += sizes[steps[j]]
        lo, hi = steps[i], steps[j]
        down = steps[0] if least is None else lo - math.ceil(-STEPS * math.log2(least)) - 1
        up = steps[-1] if least is None else hi
        probes = sum(n for x, n in sizes.items() if down <= x <= up)
        splits, shares = -(-own // cap), max(1, -(-probes // (SHARE * cap)))
        out.append((lo, hi, down, up, base, splits, shares))
        base += splits * shares
        i = j + 1
    return out


def dealt(sets: DataFrame, least: float | None) -> DataFrame:
    """(task, role, ...) of sets (c, m, ...): role 0 is held by the task, role 1 is looked up there; a task's rows lie together, in this order.
    ``least`` is the share of the larger set's size that the smaller one must have; without it all meet all."""
    sets = sets.where("c is not null").withColumn("step", F.floor(F.log2(F.col("m").cast("double")) * STEPS).cast("int"))
    cells = plan({x["step"]: x["m"] for x in sets.groupBy("step").agg(F.sum("m").alias("m")).collect()}, least)
    names = [c for c in sets.columns if c != "step"]

    def run(batches):
        for b in small(batches):
            h = mix(b.column("c").to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64))
            step = b.column("step").to_numpy(zero_copy_only=False)
            for lo, hi, down, up, base, splits, shares in cells:
                own, come = np.flatnonzero((step >= lo) & (step <= hi)), np.flatnonzero((step >= down) & (step <= up))
                held = base + (h[own] % np.uint64(splits)).astype(np.int64) * shares
                asks = base + ((h[come] >> np.uint64(32)) % np.uint64(shares)).astype(np.int64)
                parts = [(own, held + k, 0) for k in range(shares)] + [(come, asks + k * shares, 1) for k in range(splits)]
                for at, task, role in parts:
                    if len(at):
                        rows = b.take(pa.array(at))
                        yield pa.RecordBatch.from_arrays([pa.array(task), pa.array(np.full(len(at), role, np.int32)), *[rows.column(n) for n in names]], names=["task", "role", *names])

    kinds = ", ".join(f"{n} {sets.schema[n].dataType.simpleString()}" for n in names)
    tasks = max(1, sum(x[5] * x[6] for x in cells))
    return sets.mapInArrow(run, f"task long, role int, {kinds}").repartition(tasks, "task").sortWithinPartitions("task", "role")


def tasks(batches):
    """(task, role, rows) of runs of a dealt table."""
    for b in small(batches, 1 << 20):
        key = b.column("task").to_numpy() * 2 + b.column("role").to_numpy()
        cuts = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
        for lo, hi in zip(cuts, cuts[1:]):
            if hi > lo:
                yield int(key[lo]) // 2, int(key[lo]) % 2, b.slice(lo, hi - lo)


def ragged(start: np.ndarray, many: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(which, place): the places start, start + 1, ... of each run."""
    which = np.repeat(np.arange(len(start)), many)
    return which, np.arange(len(which)) + np.repeat(start - np.cumsum(many) + many, many)


def parities(row: np.ndarray, token: np.ndarray, n: int, width: int) -> np.ndarray:
    """A bitmap for each set: whether an odd number of its tokens falls on a bit. Two bitmaps differ in no more bits than the sets in tokens."""
    place = (mix(token) >> np.uint64(64 - width.bit_length() + 1)).astype(np.int64)
    out = np.zeros((n, width // 64), np.uint64)
    order = np.argsort(row, kind="stable")
    row, place = row[order], place[order]
    step = max(1, (1 << 24) // width)
    for lo in range(0, n, step):
        hi = min(n, lo + step)
        i, j = np.searchsorted(row, (lo, hi))
        flat = np.zeros((hi - lo) * width, np.uint8)
        np.add.at(flat, (row[i:j] - lo) * width + place[i:j], 1)
        out[lo:hi] = np.packbits(flat.reshape(hi - lo, width) & 1, axis=1).view(np.uint64)
    return out


class Cell:
    """The sets that a task holds, and their first tokens by token."""

    def __init__(self, parts: list[pa.RecordBatch], least: float):
        b = pa.Table.from_batches(parts).combine_chunks().to_batches()[0]
        self.least, self.c, self.m = least, b.column("c").to_numpy(), b.column("m").to_numpy().astype(np.int64)
        self.n = b.column("n").to_numpy() if "n" in b.schema.names else None
        row, token = unpack(b.column("common"), b.column("rare"))
        self.width = 1 << min(16, max(9, int(6 * self.m.max()).bit_length()))
        self.bits = parities(row, token, len(self.c), self.width)
        self.tokens, at, df = np.unique(token, return_inverse=True, return_counts=True)
        self.place = np.empty(len(df), np.int64)
        self.place[np.argsort(df, kind="stable")] = np.arange(len(df))
        p = self.place[at]
        order = np.lexsort((p, row))
        row, self.p = row[order], p[order].astype(np.int32)
        self.kept = np.bincount(row, minlength=len(self.c))
        self.begin = np.concatenate(([0], np.cumsum(self.kept)))
        left = self.begin[row + 1] - np.arange(len(row))  # of what is shared with some set
        early = np.flatnonzero(left >= np.ceil(least * self.m[row] - 1e-9))
        key = (self.p[early].astype(np.int64) << 32) + self.m[row[early]]
        order = np.argsort(key, kind="stable")
        early, self.key = early[order], key[order]
        self.who = row[early].astype(np.int32)
        # overlap is at most what is left from a shared token on: of this set, enough for a set of at most so many tokens
        self.room = (left[early] / (least / (1 + least)) - self.m[self.who] + 1e-6).astype(np.float32)

    def alike(self, b: pa.RecordBatch):
        """(x, y, i, u): a set that is looked up, larger ones held here that are alike, sizes of the intersections and unions."""
        c, m, least = b.column("c").to_numpy(), b.column("m").to_numpy().astype(np.int64), self.least
        row, token = unpack(b.column("common"), b.column("rare"))
        if not len(self.tokens) or not len(token):
            return
        kept = np.bincount(row, minlength=len(c))
        bits = parities(row, token, len(c), self.width)
        at = np.minimum(np.searchsorted(self.tokens, token), len(self.tokens) - 1)
        known = self.tokens[at] == token
        row, p = row[known], self.place[at[known]]
        order = np.lexsort((p, row))
        row, p = row[order], p[order]
        begin = np.concatenate(([0], np.cumsum(np.bincount(row, minlength=len(c)))))
        left = begin[row + 1] - np.arange(len(row))
        early = np.flatnonzero(left >= np.ceil(2 * least / (1 + least) * m[row] - 1e-9))
        r, q, left = row[early], p[early], left[early]
        # of the sets that hold the token, those from this size up to what the limit, or what is left here, allows
        most = np.minimum(m[r] / least, left / (least / (1 + least)) - m[r]) + 1e-6
        start = np.searchsorted(self.key, (q << 32) + m[r])
        many = np.maximum(0, np.searchsorted(self.key, (q << 32) + np.maximum(0, np.floor(most)).astype(np.int64), "right") - start)
        upto = np.cumsum(many)
        ends = np.searchsorted(r, np.arange(len(c)), "right")  # entries up to the end of each set
        lo = 0
        while lo < len(c):
            e0 = ends[lo - 1] if lo else 0
            done = upto[e0 - 1] if e0 else 0
            hi = lo + 1
            while hi < len(c) and (upto[ends[hi] - 1] if ends[hi] else 0) - done <= CHUNK:
                hi += 1
            e = slice(e0, ends[hi - 1])
            which, j = ragged(start[e], many[e])
            x = r[e][which]
            enough = self.room[j] >= m[x].astype(np.float32) - np.float32(1e-3)
            key = np.unique(x[enough] * len(self.c) + self.who[j[enough]])
            x, y = key // len(self.c), key % len(self.c)
            larger = (m[x] < self.m[y]) | (c[x] < self.c[y])
            x, y = x[larger], y[larger]
            need = np.ceil(least / (1 + least) * (m[x] + self.m[y]) - 1e-9).astype(np.int64)
            near = np.zeros(len(x), bool)
            step = max(1, CHUNK // self.width * 16)
            for k in range(0, len(x), step):
                s = slice(k, k + step)
                near[s] = np.bitwise_count(bits[x[s]] ^ self.bits[y[s]]).sum(axis=1, dtype=np.int64) <= kept[x[s]] + self.kept[y[s]] - 2 * need[s]
            x, y, need = x[near], y[near], need[near]
            mark = np.zeros(len(self.tokens), bool)
            cuts = [0, *(np.flatnonzero(np.diff(x)) + 1).tolist(), len(x)]
            for k, n in zip(cuts, cuts[1:]):
                if n == k:
                    continue
                own = p[begin[x[k]] : begin[x[k] + 1]]
                mark[own] = True
                runs = max(1, CHUNK // int(self.kept[y[k:n]].max()))
                for f in range(k, n, runs):
                    them = y[f : min(n, f + runs)]
                    size = self.kept[them]  # never none: they share a token
                    _, places = ragged(self.begin[them], size)
                    i = np.add.reduceat(mark[self.p[places]], np.cumsum(size) - size, dtype=np.int64)
                    u = m[x[k]] + self.m[them] - i
                    ok = i * 10**7 >= round(least * 10**7) * u
                    if ok.any():
                        yield x[k], them[ok], i[ok], u[ok]
                mark[own] = False
            lo = hi


class Posts:
    """The sets that a task holds, by token."""

    def __init__(self, parts: list[pa.RecordBatch]):
        b = pa.Table.from_batches(parts).combine_chunks().to_batches()[0]
        self.n = b.column("n").to_numpy()
        row, token = unpack(b.column("common"), b.column("rare"))
        order = np.argsort(token, kind="stable")
        self.who = row[order].astype(np.int32)
        self.tokens, self.start = np.unique(token[order], return_index=True)
        self.start = np.append(self.start, len(order))

    def sums(self, b: pa.RecordBatch) -> np.ndarray:
        """For each row the sum of ``n`` over the sets held here that share a token with it, each once."""
        got = np.zeros(b.num_rows, np.int64)
        row, token = unpack(b.column("common"), b.column("rare"))
        if not len(self.tokens) or not len(token):
            return got
        at = np.minimum(np.searchsorted(self.tokens, token), len(self.tokens) - 1)
        known = self.tokens[at] == token
        row, at = row[known], at[known]
        order = np.argsort(row, kind="stable")
        row, at = row[order], at[order]
        start, many = self.start[at], self.start[at + 1] - self.start[at]
        mark = np.zeros(len(self.n), bool)
        cuts = [0, *(np.flatnonzero(np.diff(row)) + 1).tolist(), len(row)]
        for lo, hi in zip(cuts, cuts[1:]):
            if hi > lo:
                them = self.who[ragged(start[lo:hi], many[lo:hi])[1]]
                mark[them] = True
                got[row[lo]] = self.n[mark].sum()
                mark[them] = False
        return got


def met(batches, least: float | None):
    """(cell, rows) of each run of sets that are looked up; (cell, None) when a task is done."""
    now, parts, cell = None, [], None
    for task, role, rows in tasks(batches):
        if task != now:
            if cell is not None:
                yield cell, None
            now, parts, cell = task, [], None
        if role == 0:
            parts.append(rows)
        elif parts or cell is not None:
            if cell is None:
                cell = Posts(parts) if least is None else Cell(parts, least)
            parts = []
            yield cell, rows
    if cell is not None:
        yield cell, None


def table(parts: list[tuple], names: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(np.int64)) for x in zip(*parts)], names=names)


def alike(sets: DataFrame, threshold: float, slack: float) -> DataFrame:
    """(a, b, sim) of all packed sets (c, m, common, rare) whose Jaccard, to six places, reaches the threshold; a is the smaller set."""
    least = threshold - slack

    def run(batches):
        out, n = [], 0
        for cell, rows in met(batches, least):
            if rows is None:
                continue
            c = rows.column("c").to_numpy()
            for x, y, i, u in cell.alike(rows):
                out.append((np.full(len(y), c[x]), cell.c[y], i, u))
                n += len(y)
                if n > 1 << 16:
                    yield table(out, ["a", "b", "i", "u"])
                    out, n = [], 0
        if out:
            yield table(out, ["a", "b", "i", "u"])

    pairs = dealt(sets.select("c", "m", "common", "rare"), least).mapInArrow(run, "a long, b long, i long, u long")
    return pairs.select("a", "b", F.round(F.col("i") / F.col("u"), 6).alias("sim")).where(F.col("sim") >= threshold)


def degrees(sets: DataFrame, threshold: float, slack: float) -> DataFrame:
    """(c, n): the sum of ``n`` over the other sets (c, m, n, common, rare) that are alike; counted where they meet, no pair is written."""
    least = threshold - slack

    def run(batches):
        held, out = None, []
        for cell, rows in met(batches, least):
            held = np.zeros(len(cell.c), np.int64) if held is None else held
            if rows is None:
                out.append((cell.c[held > 0], held[held > 0]))
                yield table(out, ["c", "n"])
                held, out = None, []
                continue
            c, n = rows.column("c").to_numpy(), rows.column("n").to_numpy()
            got, own = np.zeros(len(c), np.int64), cell.n
            for x, y, _, _ in cell.alike(rows):
                got[x] += own[y].sum()
                held[y] += n[x]
            out.append((c[got > 0], got[got > 0]))

    found = dealt(sets.select("c", "m", "n", "common", "rare"), least).mapInArrow(run, "c long, n long")
    return found.groupBy("c").agg(F.sum("n").alias("n"))


def unions(sets: DataFrame) -> DataFrame:
    """(c, n): the sum of ``n`` over all packed sets (c, m, n, common, rare) that share a token with c, itself included."""

    def run(batches):
        for cell, rows in met(batches, None):
            if rows is not None:
                c, got = rows.column("c").to_numpy(), cell.sums(rows)
                yield table([(c[got > 0], got[got > 0])], ["c", "n"])

    found = dealt(sets.select("c", "m", "n", "common", "rare"), None).mapInArrow(run, "c long, n long")
    return found.groupBy("c").agg(F.sum("n").alias("n"))


def sharing(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Those of ``pairs`` (x, y) whose packed sets (c, common, rare) share a token."""
    side = lambda i: sets.select(F.col("c").alias(i), F.col("common").alias(f"common_{i}"), F.col("rare").alias(f"rare_{i}"))

    def run(batches):
        for b in small(batches):
            row, token = (np.concatenate(x) for x in zip(*[unpack(b.column(f"common_{i}"), b.column(f"rare_{i}")) for i in "xy"]))
            order = np.lexsort((token, row))
            row, token = row[order], token[order]
            rows = pa.array(np.unique(row[1:][(row[1:] == row[:-1]) & (token[1:] == token[:-1])]))
            yield pa.RecordBatch.from_arrays([b.column(i).take(rows) for i in "xy"], names=["x", "y"])

    return pairs.join(side("x"), "x").join(side("y"), "y").mapInArrow(run, "x long, y long")
