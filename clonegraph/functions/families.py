"""Hash families for other spaces, as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def minhash(tokens: Column, seed: int) -> Column:
    """Least seeded hash of a set: equal with the chance of its Jaccard coefficient."""
    return F.array_min(F.transform(tokens, lambda t: F.md5(F.concat(t, F.lit(f":{seed}")))))


def hamming(bits: Column, places: list[int]) -> Column:
    """Bits at sampled places."""
    return F.concat(*[F.substring(bits, p, 1) for p in places])


def pstable(vector: Column, plane: list[float], shift: float, width: float) -> Column:
    """Slot of a projection on a line cut into slots of one width."""
    dot = F.aggregate(F.zip_with(vector, F.array(*[F.lit(float(x)) for x in plane]), lambda a, b: a.cast("double") * b), F.lit(0.0), lambda acc, x: acc + x)
    return F.floor(F.round(dot + shift, 9) / width).cast("long")
