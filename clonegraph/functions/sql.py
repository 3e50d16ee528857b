"""The engine's functions for SQL users: temporary functions of a session."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import hyperplanes


def register(spark: SparkSession) -> list[str]:
    """cosine_sim(x, y) of vectors, coverage_sim(nodes, edges, size), ball_radius(k, n) and hyperplane_bits(features, k); all but the last stay in the JVM."""
    dot = "aggregate(zip_with({}, {}, (a, b) -> CAST(a AS DOUBLE) * b), CAST(0 AS DOUBLE), (s, v) -> s + v)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION cosine_sim(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS DOUBLE RETURN {dot.format('x', 'y')} / nullif(sqrt({dot.format('x', 'x')} * {dot.format('y', 'y')}), 0)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION coverage_sim(nodes BIGINT, edges BIGINT, size BIGINT) RETURNS DOUBLE RETURN round((nodes + edges) / nullif(size, 0), 6)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ball_radius(k INT, n BIGINT) RETURNS DOUBLE RETURN pi() * (1 - pow(pow(n, -0.5), 1.0 / k))")

    @F.udf("string", useArrow=True)
    def hyperplane_bits(features, k):
        import numpy as np

        total = np.zeros(k, np.int64)
        for f in features or ():
            total += hyperplanes.signs(f, 1, 0)[:k]
        return "".join("1" if x >= 0 else "0" for x in total)

    spark.udf.register("hyperplane_bits", hyperplane_bits)
    return ["cosine_sim", "coverage_sim", "ball_radius", "hyperplane_bits"]

