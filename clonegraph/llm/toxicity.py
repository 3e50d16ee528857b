"""Toxicity by maximum-scoring segments.

Words (runs of bytes other than white space and ASCII punctuation, A-Z lower-cased) get log-odds of
toxic against clean documents under Dirichlet priors that are proportional to the training sample. A drift
makes the mean score negative. A linear scan of each text finds every maximal scoring segment
(each one a passage that no extension or cut improves); a segment's extreme-value p follows from
its score, the text's length and the root of the score distribution on clean documents. A logistic
curve over the strongest segment and the sum of the significant ones gives the score.

Only labelled documents of the fitting folds are learnt from, at most ``TRAIN`` of each class
(least hash of the id first). Labels, language, source and id are no inputs of a score.

Null and empty texts have no segment and get the curve's lowest value. With no label of one class,
all scores are 0. Repeated rows get equal scores; a document with several labels is toxic if one
says so; null labels are not used. Rows with a null id are scored and never learnt from. Very long texts are
scanned whole, in linear time. Columns of any name come back as they are (an older ``toxicity`` is replaced).
An empty table of documents or labels gives an empty result or scores of 0.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import kernels
from .runtime import as_text, chunks, lean, with_field

TRAIN, LEAST, Z, DRIFT = 20000, 3, 3.0, 0.05
CUT = 0.3
LAMBDA_K, SIGNIFICANT = 0.1, 0.05
GAPS = kernels.SPACE.copy()
GAPS[[i for i in range(33, 127) if not chr(i).isalnum()]] = True


def tokens(buf: np.ndarray, offs: np.ndarray):
    """Word hashes and row offsets, with punctuation as white space."""
    flat = kernels.LOWER[buf]
    flat[GAPS[buf]] = 32
    start, end, hashes, woff = kernels.words(flat, offs)
    return start, end, hashes, woff


def maximal_segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments [start, end) of a row of scores, left to right, in linear time."""
    total = np.concatenate([[0.0], np.cumsum(scores)])
    stack: list[list] = []  # start, end, sum before, sum at the end, nearest segment with a smaller sum before
    for i in np.flatnonzero(scores > 0).tolist():
        start, end, left, right = i, i + 1, float(total[i]), float(total[i + 1])
        j = len(stack) - 1
        while True:
            while j >= 0 and stack[j][2] >= left:
                j = stack[j][4]
            if j < 0 or stack[j][3] >= right:
                stack.append([start, end, left, right, j])
                break
            start, left = stack[j][0], stack[j][2]
            up = stack[j][4]
            del stack[j:]
            j = up
    return [(s, e, r - l) for s, e, l, r, _ in stack]


class Model:
    """Scores of words and what turns segments into a probability."""

    def __init__(self, words: np.ndarray, counts: np.ndarray, totals: tuple[float, float]):
        """counts: (toxic, clean) documents with each word; totals: their sums over all words."""
        self.curve = None
        self.ready = bool(totals[0] and totals[1])
        if not self.ready:
            return
        t, c = counts[:, 0].astype(float), counts[:, 1].astype(float)
        share = (t + c) / sum(totals)
        prior = min(totals)  # the prior weighs as much as the smaller class
        a = prior * share
        odds = lambda x, n: np.log((x + a) / (n + prior - x - a))
        delta = odds(t, totals[0]) - odds(c, totals[1])
        z = delta / np.sqrt(1 / (t + a) + 1 / (c + a))
        keep = np.flatnonzero(np.abs(z) >= Z)
        order = keep[np.argsort(words[keep])]
        self.words, self.scores = words[order], np.where(z[order] > 0, delta[order], np.maximum(delta[order], -1.0))
        q = c[order] / totals[1]
        self.root = self._root(np.append(self.scores - DRIFT, -DRIFT), np.append(q, max(0.0, 1 - q.sum())))

    @staticmethod
    def _root(s: np.ndarray, p: np.ndarray) -> float:
        """The positive root of sum p * exp(x s) = 1; 1 if there is none below 20."""
        f = lambda x: float((p * np.exp(np.minimum(x * s, 600))).sum() - 1)
        hi = 1e-3
        while f(hi) < 0 and hi < 20:
            hi *= 1.5
        lo = hi / 1.5
        if f(hi) < 0 or f(lo) > 0:
            return 1.0
        for _ in range(60):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if f(mid) < 0 else (lo, mid)
        return (lo + hi) / 2

    def word_scores(self, hashes: np.ndarray) -> np.ndarray:
        if not len(self.words):
            return np.zeros(len(hashes))
        at = np.minimum(np.searchsorted(self.words, hashes), len(self.words) - 1)
        return np.where(self.words[at] == hashes, self.scores[at], 0.0)

    def segments(self, scores: np.ndarray) -> list[tuple[int, int, float, float]]:
        """Maximal segments of a text with their extreme-value p."""
        n = max(1, len(scores))
        return [(s, e, x, float(-np.expm1(-LAMBDA_K * n * np.exp(-self.root * x)))) for s, e, x in maximal_segments(scores - DRIFT)]

    def features(self, texts: pa.Array) -> np.ndarray:
        """Per text: extreme-value score of the best segment, sum of the significant segments."""
        out = np.zeros((len(texts), 2))
        if not self.ready:
            return out
        for lo, _, buf, offs in chunks(texts):
            _, _, hashes, woff = tokens(buf, offs)
            scores = self.word_scores(hashes)
            some = np.concatenate([[0], np.cumsum(scores > 0)])
            for r in np.flatnonzero(np.diff(some[woff])):
                found = self.segments(scores[woff[r] : woff[r + 1]])
                best = max(x for _, _, x, _ in found)
                strong = [x for _, _, x, p in found if p < SIGNIFICANT]
                n = woff[r + 1] - woff[r]
                out[lo + r] = max(0.0, self.root * best - np.log(LAMBDA_K * n)) / 4, np.log1p(sum(strong))
        return out

    def calibrate(self, x: np.ndarray, y: np.ndarray) -> None:
        """A logistic curve by Newton steps with a small ridge."""
        x = np.column_stack([np.ones(len(x)), x])
        w = np.zeros(x.shape[1])
        for _ in range(50):
            p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
            g = x.T @ (y - p) - 1e-2 * w
            h = (x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(len(w))
            step = np.linalg.solve(h, g)
            w += step
            if np.abs(step).max() < 1e-9:
                break
        self.curve = w

    def score(self, texts: pa.Array) -> np.ndarray:
        if not self.ready or self.curve is None:
            return np.zeros(len(texts))
        x = np.column_stack([np.ones(len(texts)), self.features(texts)])
        return 1 / (1 + np.exp(-np.clip(x @ self.curve, -30, 30)))


def held_out() -> Column:
    """Whether a row belongs to the fold that nothing is learnt from; a null id does not."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def training(docs: DataFrame, labels: DataFrame, train: int = TRAIN) -> DataFrame:
    """(text, toxic) of at most ``train`` labelled documents of each class, none from the held-out fold."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic in (0, 1)").where(~held_out())
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic")).withColumn("h", F.xxhash64("doc_id"))
    part = lambda v: known.where(F.col("toxic") == v).orderBy("h", "doc_id").limit(train)
    known = F.broadcast(part(0).unionByName(part(1)).drop("h"))  # at most 2 * train rows
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text"))
    return texts.join(known, "doc_id").select("text", "toxic")


def fit(docs: DataFrame, labels: DataFrame, train: int = TRAIN) -> Model:
    """Counts words of the training rows in Spark, then calibrates on their features; both are bounded by ``train``."""
    rows = training(docs, labels, train)

    def count(batches):
        sums: dict[int, np.ndarray] = {0: [], 1: []}
        for b in batches:
            y = np.array(b.column(1).to_pylist())
            for lo, hi, buf, offs in chunks(b.column(0)):
                _, _, h, woff = tokens(buf, offs)
                once = [kernels.distinct(h[s:e]) for s, e in zip(woff, woff[1:])]
                for v in (0, 1):
                    if rows_of := [w for w, label in zip(once, y[lo:hi]) if label == v]:
                        sums[v].append(np.unique(np.concatenate(rows_of), return_counts=True))
        for v, parts in sums.items():
            if parts:
                h, inverse = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
                n = np.bincount(inverse, np.concatenate([p[1] for p in parts])).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n * v), pa.array(n * (1 - v))], names=["word", "t", "c"])

    counted = rows.mapInArrow(lean(count), "word long, t long, c long").groupBy("word").agg(F.sum("t").alias("t"), F.sum("c").alias("c"))
    own = counted.agg(F.sum("t").alias("t"), F.sum("c").alias("c")).first()
    table = counted.where(F.col("t") + F.col("c") >= LEAST).toArrow()
    words = table.column("word").to_numpy().view(np.uint64)
    model = Model(words, np.column_stack([table.column("t").to_numpy(), table.column("c").to_numpy()]), (own["t"] or 0, own["c"] or 0))
    if not model.ready:
        return model

    def features(batches):
        for b in batches:
            x = model.features(b.column(0))
            yield pa.RecordBatch.from_arrays([*(pa.array(x[:, i]) for i in range(2)), b.column(1)], names=["a", "b", "y"])

    got = rows.mapInArrow(lean(features), "a double, b double, y int").toArrow().to_pandas()
    model.calibrate(got[["a", "b"]].to_numpy(), got["y"].to_numpy())
    return model


def scored(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """``docs`` with ``toxicity double`` added (an older column of that name is replaced)."""
    kept = docs.drop("toxicity")

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(model.score(b.column(b.schema.get_field_index(text)).fill_null("")))], names=[*b.schema.names, "toxicity"])

    return kept.mapInArrow(lean(run), with_field(kept, "toxicity", "double"))


def passages(docs: DataFrame, model: Model, p: float = SIGNIFICANT) -> DataFrame:
    """Every significant passage: doc_id, start and end (bytes of UTF-8), score, p."""

    def run(batches):
        for b in batches:
            rows = []
            ids = b.column(0).to_pylist()
            for lo, hi, buf, offs in chunks(b.column(1)):
                if not model.ready:
                    continue
                start, end, hashes, woff = tokens(buf, offs)
                scores = model.word_scores(hashes)
                for r in range(hi - lo):
                    w = woff[r]
                    rows += [(ids[lo + r], int(start[w + s] - offs[r]), int(end[w + e - 1] - offs[r]), x, q) for s, e, x, q in model.segments(scores[w : woff[r + 1]]) if q < p]
            yield pa.RecordBatch.from_pylist([dict(zip(("doc_id", "start", "end", "score", "p"), r)) for r in rows], pa.schema([("doc_id", pa.int64()), ("start", pa.int32()), ("end", pa.int32()), ("score", pa.float64()), ("p", pa.float64())]))

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text")).mapInArrow(lean(run), "doc_id long, start int, end int, score double, p double")


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    model = fit(docs, labels)
    rows = scored(docs.select(F.col("doc_id").cast("long").alias("doc_id"), as_text().alias("text"), held_out().alias("held_out")), model)
    return rows.select("doc_id", "held_out", F.col("toxicity").alias("score"), (F.col("toxicity") >= CUT).cast("int").alias("predicted"))
