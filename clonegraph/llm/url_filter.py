"""URL filters: rules by host and path, and a character language-model ratio for the rest.

Two smoothed variable-order Markov models, one of accepted and one of rejected URLs, are counted in
Spark over all URLs that the rules decide, but for a quarter by a hash of their text. A context of up to ``ORDER`` characters predicts the next; each order is blended with the
next shorter one by the number of different characters seen after it, down to a uniform one. The
score is the difference of the two log-likelihoods over the length; its threshold is the middle of
the two classes' means on all URLs of that quarter. If one class is missing, all URLs
without a rule are allowed.

A null URL, or one without ``://``, has an empty host and path, fits no rule and is scored by its
text as it stands (empty: score 0, at or above no threshold but 0 or less). Repeated rows get equal results, rows with a null
id are judged too; very long URLs are read whole; extra columns, whatever their names, are not read; an empty
table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .runtime import byte_view, chunks, partitions

# The rules (verdict, host and path).
RULES = (("block", "example.org/en/1"), ("block", "example.org/es/"), ("allow", "com/fr/"), ("block", "com/de/"), ("allow", "org/"))
ORDER, BITS = 5, 18
#: Cells of a table in one row, and rows of an Arrow batch of counts.
CELLS, SENT = 1 << 12, 1 << 16
UPPER, LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host(url: Column) -> Column:
    rest = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(rest, UPPER, LOW)


def path(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def rule(host: Column, path: Column, rules=RULES) -> Column:
    """The longest rule that fits, or null."""
    out = F.lit(None).cast("string")
    for _, r in sorted(rules, key=lambda r: len(r[1])):
        h, _, p = r.partition("/")
        out = F.when(((host == h) | host.endswith("." + h)) & path.startswith("/" + p), F.lit(r)).otherwise(out)
    return out


def _contexts(buf: np.ndarray, offs: np.ndarray, k: int) -> np.ndarray:
    """A hash of the k characters before each position (fewer at a row's start, which counts as context too)."""
    h = np.full(len(buf), k + 1, np.uint64)
    inside = np.arange(len(buf)) - np.repeat(offs[:-1], np.diff(offs))
    for i in range(1, k + 1):
        prev = np.zeros(len(buf), np.uint64)
        prev[i:] = buf[: len(buf) - i]
        h = h * np.uint64(0x100000001B3) + np.where(inside >= i, prev + np.uint64(1), np.uint64(0))
    h ^= h >> np.uint64(29)
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    return (h ^ h >> np.uint64(32)) & np.uint64((1 << BITS) - 1)


class Markov:
    """Counts after contexts of 0 to ``order`` characters, in tables of fixed size."""

    def __init__(self, order: int = ORDER):
        self.order = order
        self.pair = [np.zeros(1 << BITS, np.int32) for _ in range(order + 1)]
        self.total = [np.zeros(1 << BITS, np.int32) for _ in range(order + 1)]
        self.kinds = [np.zeros(1 << BITS, np.int32) for _ in range(order + 1)]

    @staticmethod
    def _joint(ctx: np.ndarray, buf: np.ndarray) -> np.ndarray:
        x = (ctx << np.uint64(8) | buf) * np.uint64(0x9E3779B97F4A7C15)
        return (x >> np.uint64(64 - BITS)).astype(np.int64)

    def fit(self, buf: np.ndarray, offs: np.ndarray) -> "Markov":
        for k in range(self.order + 1):
            ctx = _contexts(buf, offs, k)
            self.pair[k] += np.bincount(self._joint(ctx, buf), minlength=1 << BITS).astype(np.int32)
            self.total[k] += np.bincount(ctx.astype(np.int64), minlength=1 << BITS).astype(np.int32)
            seen = np.unique(ctx << np.uint64(8) | buf) >> np.uint64(8)
            self.kinds[k] += np.bincount(seen.astype(np.int64), minlength=1 << BITS).astype(np.int32)
        return self

    def log_likelihood(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Mean log-likelihood of a character, row by row; 0 for an empty row."""
        p = np.full(len(buf), 1 / 256)
        for k in range(self.order + 1):
            ctx = _contexts(buf, offs, k)
            at = ctx.astype(np.int64)
            n, m = self.total[k][at], self.kinds[k][at]
            p = np.where(n > 0, (np.minimum(self.pair[k][self._joint(ctx, buf)], n) + m * p) / np.maximum(n + m, 1), p)
        total = np.concatenate([[0], np.cumsum(np.log(p))])
        return (total[offs[1:]] - total[offs[:-1]]) / np.maximum(np.diff(offs), 1)


class Filter:
    """The two models and the threshold between them."""

    def __init__(self, accepted: list[str], rejected: list[str]):
        self.one_sided = not accepted or not rejected
        if self.one_sided:
            return
        part = lambda rows, held: byte_view(pa.array([r for i, r in enumerate(rows) if (i % 4 == 3) == held] or rows))
        self.good, self.bad = Markov().fit(*part(accepted, False)), Markov().fit(*part(rejected, False))
        self.threshold = 0.0
        self.threshold = float(self.score(*part(accepted, True)).mean() + self.score(*part(rejected, True)).mean()) / 2

    def score(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        return self.good.log_likelihood(buf, offs) - self.bad.log_likelihood(buf, offs)


def counted(rows: DataFrame) -> dict[str, Markov]:
    """The models of the classes of ``rows`` (url, v). Tasks send their distinct (context, character) with counts; sums by table
    cell are packed in chunks of fixed size, so what reaches the driver does not grow with the rows."""

    def count(batches):
        sums: dict = {}
        for b in batches:
            side = np.array(b.column(1).to_pylist(), object)
            for v in ("allow", "block"):
                for _, _, buf, offs in chunks(b.column(0).filter(pa.array(side == v))):
                    for k in range(ORDER + 1):
                        x, n = np.unique(_contexts(buf, offs, k) << np.uint64(8) | buf, return_counts=True)
                        parts = sums.setdefault((v, k), [])
                        parts.append((x, n))
                        if len(parts) > 16:
                            parts[:] = [_merged(parts)]
        for (v, k), parts in sums.items():
            x, n = _merged(parts)
            for lo in range(0, len(x), SENT):
                some = slice(lo, lo + SENT)
                yield pa.RecordBatch.from_arrays([pa.array([v] * len(x[some])), pa.array([k] * len(x[some]), pa.int32()), pa.array(x[some].astype(np.int64)), pa.array(n[some].astype(np.int64))], names=["v", "k", "x", "n"])

    def pack(batches):
        found: dict = {}
        for b in batches:
            v, k, which, cell, n = (c.to_numpy(zero_copy_only=False) for c in b.columns)
            for key in set(zip(v, k, which, cell // CELLS)):
                own = (v == key[0]) & (k == key[1]) & (which == key[2]) & (cell // CELLS == key[3])
                np.add.at(found.setdefault(key, np.zeros(CELLS, np.int64)), cell[own] % CELLS, n[own])
        v, k, which, chunk = zip(*found) if found else ((), (), (), ())
        yield pa.RecordBatch.from_arrays([pa.array(v, pa.string()), pa.array(k, pa.int32()), pa.array(which, pa.int32()), pa.array(chunk, pa.int64()), pa.array([x.tobytes() for x in found.values()], pa.binary())], names=["v", "k", "which", "chunk", "counts"])

    seen = rows.select("url", "v").mapInArrow(count, "v string, k int, x long, n long").groupBy("v", "k", "x").agg(F.sum("n").alias("n"))
    cells = F.explode(F.array(*[F.struct(F.lit(i).alias("which"), c.alias("cell"), n.alias("n")) for i, (c, n) in enumerate(((_joint_cell(), F.col("n")), (F.shiftright("x", 8), F.col("n")), (F.shiftright("x", 8), F.lit(1).cast("long"))))]))
    by_cell = seen.select("v", "k", cells.alias("c")).select("v", "k", "c.which", "c.cell", "c.n").groupBy("v", "k", "which", "cell").agg(F.sum("n").alias("n"))
    dealt = by_cell.repartition(partitions(rows.sparkSession), "v", "k", "which", F.shiftright("cell", CELLS.bit_length() - 1))
    out: dict[str, Markov] = {}
    for r in dealt.mapInArrow(pack, "v string, k int, which int, chunk long, counts binary").toArrow().to_pylist():
        m = out.setdefault(r["v"], Markov())
        table = (m.pair, m.total, m.kinds)[r["which"]]
        n = np.frombuffer(r["counts"], np.int64)
        if n.max() > np.iinfo(np.int32).max:
            table[r["k"]] = table[r["k"]].astype(np.float64)
        table[r["k"]][r["chunk"] * CELLS : (r["chunk"] + 1) * CELLS] = n
    return out


def _merged(parts: list) -> tuple[np.ndarray, np.ndarray]:
    x, at = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
    return x, np.bincount(at, np.concatenate([p[1] for p in parts]))


def _joint_cell() -> Column:
    """``Markov._joint`` of a packed context and character, as a column."""

    @F.pandas_udf("long")
    def cell(x: pd.Series) -> pd.Series:
        x = x.to_numpy().astype(np.uint64)
        return pd.Series(Markov._joint(x >> np.uint64(8), x & np.uint64(255)))

    return cell("x")


def fit(pages: DataFrame, rules=RULES) -> Filter:
    """Models and threshold from all URLs that rules decide. A quarter, told by a hash of the text, is held out for the threshold;
    a class without URLs in one of the two parts uses all of its URLs there."""
    known = pages.select(F.col("url").cast("string").alias("url")).where("url is not null")
    known = known.withColumn("r", rule(host(F.col("url")), path(F.col("url")), rules)).where("r is not null")
    verdict = F.lit(None)
    for v, r in rules:
        verdict = F.when(F.col("r") == r, F.lit(v)).otherwise(verdict)
    known = known.select("url", verdict.alias("v"), (F.pmod(F.xxhash64("url"), F.lit(4)) == 3).alias("held"))
    sizes = {(r["v"], r["held"]) for r in known.groupBy("v", "held").agg(F.count("*")).collect()}  # four rows at most
    out = Filter([], [])
    if {v for v, _ in sizes} != {"allow", "block"}:
        return out

    def part(held: bool) -> DataFrame:
        whole = [v for v in ("allow", "block") if (v, held) not in sizes]
        return known.where((F.col("held") == held) | F.col("v").isin(*whole) if whole else F.col("held") == held)

    models = counted(part(False))
    out.one_sided, out.good, out.bad, out.threshold = False, models["allow"], models["block"], 0.0
    score = scorer(pages.sparkSession.sparkContext.broadcast(out))
    means = part(True).groupBy("v").agg(F.avg(score("url")).alias("m")).collect()  # two rows
    out.threshold = sum(r["m"] for r in sorted(means, key=lambda r: r["v"])) / 2
    return out


def scorer(model):
    """The score of a column of URLs by a broadcast model."""

    @F.pandas_udf("double")
    def score(urls: pd.Series) -> pd.Series:
        f = model.value
        if f.one_sided:
            return pd.Series([None] * len(urls), dtype="float64")
        return pd.Series(np.concatenate([np.zeros(0), *(f.score(buf, offs) for _, _, buf, offs in chunks(pa.array(urls.fillna("").tolist(), pa.string())))]))

    return score


def judge(pages: DataFrame, rules=RULES) -> DataFrame:
    """Per page: page_id, host, path, rule, verdict, and the model's ``score`` (null where it has no models)."""
    model = pages.sparkSession.sparkContext.broadcast(fit(pages, rules))
    score = scorer(model)
    cut = model.value.threshold if not model.value.one_sided else 0.0
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"))
    rows = rows.select("page_id", host(F.col("url")).alias("host"), path(F.col("url")).alias("path"), score("url").alias("score"))
    rows = rows.withColumn("rule", rule(F.col("host"), F.col("path"), rules))
    verdict = F.when(F.coalesce("score", F.lit(cut)) >= cut, "allow").otherwise("block")
    for v, r in rules:
        verdict = F.when(F.col("rule") == r, F.lit(v)).otherwise(verdict)
    return rows.select("page_id", "host", "path", "rule", verdict.alias("verdict"), "score")
