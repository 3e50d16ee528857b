"""Random-hyperplane signatures whose components come from hashing the feature's name.

No matrix and no dictionary exists: the md5 of "feature:seed:tree" has 128 bits, and bit i says
whether the feature's component on hyperplane i is +1 or -1. A signature bit is 1 where the
weighted sum of the components is not negative.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

try:  # the same digest without the set-up of OpenSSL, which costs more than a short text
    from _md5 import md5
except ImportError:
    from hashlib import md5

BITS = 128


def signs(feature: str, seed: int, tree: int) -> np.ndarray:
    raw = hashlib.md5(f"{feature}:{seed}:{tree}".encode()).digest()
    return np.unpackbits(np.frombuffer(raw, np.uint8)).astype(np.int64) * 2 - 1


def _ones(features: list[bytes], k: int, trees: range | tuple[int, ...], seed: int) -> np.ndarray:
    """Bits 0 and 1 of the components of each feature, tree after tree; each tree's are filled up to bytes of the digest."""
    raw = b"".join(md5(f + tail).digest() for tail in (f":{seed}:{t}".encode() for t in trees) for f in features)
    digests = np.frombuffer(raw, np.uint8).reshape(len(trees), len(features), BITS // 8)
    return np.concatenate([np.unpackbits(d[:, : -(-k // 8)], axis=1) for d in digests], axis=1)


def _counted(ones: np.ndarray, at: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """For each run of ``sizes`` occurrences in ``at``, how many of them have each bit."""
    out = np.zeros((len(sizes), ones.shape[1]), np.int64)
    some = np.flatnonzero(sizes)
    if not len(some):
        return out
    wide = np.zeros((len(ones), -(-ones.shape[1] // 8) * 8), np.uint8)
    wide[:, : ones.shape[1]] = ones
    ends = np.cumsum(sizes)
    # a byte counts up to 255, so eight columns are added at once where no run is longer
    sums = np.add.reduceat(wide.view(np.uint64)[at], (ends - sizes)[some], axis=0).view(np.uint8)
    out[some] = sums[:, : ones.shape[1]]
    for i in np.flatnonzero(sizes > 255):
        run = at[ends[i] - sizes[i] : ends[i]]
        out[i] = sum(ones[run[j : j + 65536]].sum(axis=0, dtype=np.int64) for j in range(0, len(run), 65536))
    return out


def _written(counts: np.ndarray, sizes: np.ndarray, k: int, trees: int):
    """Signatures as strings of k digits for each tree: 1 where not less than half of the components are +1."""
    import pyarrow as pa

    step = counts.shape[1] // max(1, trees)
    digits = (2 * counts >= sizes[:, None]).astype(np.uint8) + ord("0")
    digits = np.ascontiguousarray(np.concatenate([digits[:, t * step : t * step + k] for t in range(trees)], axis=1))
    offsets = np.arange(len(sizes) + 1, dtype=np.int32) * (k * trees)
    return pa.StringArray.from_buffers(len(sizes), pa.py_buffer(offsets), pa.py_buffer(digits))


def signature(features: Column, k: int, tree: int = 0, seed: int = 1) -> Column:
    """Signature of a bag of features (repeats are weights) as a string of k digits 0 and 1; Arrow batches, one md5 a distinct feature of a batch."""

    @F.arrow_udf("string")
    def run(bags):
        import pyarrow.compute as pc

        sizes = pc.fill_null(pc.list_value_length(bags), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        found = bags.flatten().dictionary_encode()
        ones = _ones([f.encode() for f in found.dictionary.to_pylist()], k, (tree,), seed)
        return _written(_counted(ones, found.indices.to_numpy(zero_copy_only=False), sizes), sizes, k, 1)

    return run(features)


def text_signatures(norm: Column, k: int, trees: int, seed: int = 1) -> Column:
    """Signatures of blocks from their normal form (tokens joined by spaces), those of all trees in one string of k digits each.

    The features are those of ``text.features``; they are put together here, once for each distinct pair of tokens in a batch,
    so that a block crosses to Python as one string.
    """

    @F.arrow_udf("string")
    def run(norms):
        import pyarrow as pa
        import pyarrow.compute as pc

        norms = pc.fill_null(norms, "")
        lists = pc.split_pattern(norms, " ")
        sizes = pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
        words = lists.flatten().dictionary_encode()
        ids = words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        empty = pc.equal(norms, "").to_numpy(zero_copy_only=False)
        starts = np.cumsum(sizes) - sizes
        later = np.ones(len(ids), bool)
        later[starts] = False
        n = max(1, len(words.dictionary))

        def pairs(first: np.ndarray, second: np.ndarray, mark: str, between: str):
            keys, at = np.unique(first * n + second, return_inverse=True)
            a, b = (pc.take(words.dictionary, pa.array(x)) for x in (keys // n, keys % n))
            return pc.binary_join_element_wise(pc.binary_join_element_wise(mark, a, ""), b, between).to_pylist(), at

        second = np.flatnonzero(later)
        operand, o = pairs(np.repeat(ids[starts], sizes - 1), ids[second], "o:", "|")
        gram, g = pairs(ids[second - 1], ids[second], "g:", " ")
        single = ["m:" + w for w in words.dictionary.to_pylist()]
        ones = _ones([f.encode() for f in single + operand + gram], k, range(trees), seed)
        # a block's occurrences one after another: its tokens, then operands, then pairs
        at = np.empty(len(ids) + 2 * len(second), np.int64)
        many = 3 * sizes - 2
        head = np.cumsum(many) - many
        within = np.arange(len(ids)) - np.repeat(starts, sizes)
        at[np.repeat(head, sizes) + within] = ids
        spot = (np.repeat(head, sizes) + np.repeat(sizes, sizes) + within)[second] - 1
        at[spot] = len(single) + o
        at[spot + np.repeat(sizes - 1, sizes)[second]] = len(single) + len(operand) + g
        counts = _counted(ones, at, many)
        many[empty] = 0
        counts[empty] = 0
        return _written(counts, many, k, trees)

    return run(norm)


def by_tree(signatures: Column, k: int, trees: int) -> Column:
    """Rows (tree, sig) of what ``text_signatures`` gives."""
    return F.inline(F.array(*[F.struct(F.lit(t).alias("tree"), F.substring(signatures, t * k + 1, k).alias("sig")) for t in range(trees)]))


def signature_native(weights: Column, k: int, tree: int = 0, seed: int = 1) -> Column:
    """The same from map<feature, weight> with built-in functions only."""
    hexed = lambda f: F.md5(F.concat(f, F.lit(f":{seed}:{tree}")))
    entries = F.transform(F.map_entries(weights), lambda e: F.struct(e["value"].cast("long").alias("w"), hexed(e["key"]).alias("h")))

    def bit(i):
        digit = lambda e: F.conv(F.substring(e["h"], i // 4 + 1, 1), 16, 10).cast("int")
        sign = lambda e: F.getbit(digit(e), F.lit(3 - i % 4)).cast("long") * 2 - 1
        return F.when(F.aggregate(entries, F.lit(0).cast("long"), lambda acc, e: acc + e["w"] * sign(e)) >= 0, "1").otherwise("0")

    return F.concat(*[bit(i) for i in range(k)])


def gaussian(dims: int, k: int, seed: int = 1) -> np.ndarray:
    """k seeded Gaussian vectors; for dense points the collision law is exact."""
    return np.random.default_rng(seed).standard_normal((k, dims))


def dense_signature(vector: Column, planes: list[list[float]]) -> Column:
    """Signature of a dense vector against given planes; sums are rounded so that their order can't flip a bit."""

    def bit(p):
        dot = F.aggregate(F.zip_with(vector, F.array(*[F.lit(float(x)) for x in p]), lambda a, b: a.cast("double") * b), F.lit(0.0), lambda acc, x: acc + x)
        return F.when(F.round(dot, 9) >= 0, "1").otherwise("0")

    return F.concat(*[bit(p) for p in planes])


def collision_probability(theta: Column) -> Column:
    """Chance that one random hyperplane leaves two vectors at this angle on one side."""
    return 1 - theta / math.pi


def sensitivity(r: float, eps: float) -> tuple[float, float, float, float]:
    """(r, eps r, p1, p2) of the family at radius r."""
    return r, eps * r, 1 - r / math.pi, 1 - eps * r / math.pi
