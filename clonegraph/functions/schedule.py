"""Depths and radii of the adaptive forest."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Level:
    level: int
    k: int
    r: float


def next_radius(r: float, c: float = 2.0) -> float:
    """Radius one level up from a level of radius r."""
    return math.pi * (1 - (1 - r / math.pi) ** c)


def radius(k: float, p: float) -> float:
    return math.pi * (1 - p ** (1 / k))


def theory(n: int, c: float = 2.0) -> tuple[float, int]:
    """Collision chance at a level's radius, and the number of trees that theory asks for."""
    p = n ** (-1 / c)
    return p, math.ceil(n ** (1 / c))


def build(n: int, c: float = 2.0, r_max: float = math.pi / 3, k0_max: int = 128, k_root: int | None = None) -> list[Level]:
    """Levels from m (root, shortest prefix) down to 0 (longest). ``k_root`` overrides the root's length."""
    p, _ = theory(max(n, 2), c)
    k = k_root or max(1, round(math.log(p) / math.log(1 - r_max / math.pi)))
    ks = [k]
    while round(ks[-1] * c) <= k0_max and round(ks[-1] * c) > ks[-1]:
        ks.append(round(ks[-1] * c))
    return [Level(len(ks) - 1 - i, k, radius(k, p)) for i, k in enumerate(ks)]


def as_table(spark: SparkSession, levels: list[Level]) -> DataFrame:
    return spark.createDataFrame([(x.level, x.k, x.r) for x in levels], "level int, k int, r double")
