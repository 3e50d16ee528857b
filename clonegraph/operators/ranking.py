"""Coverage similarity and ranked lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

KEY = ["ft", "fs"]


def coverage(pairs: DataFrame, links: DataFrame, functions: DataFrame, edges: DataFrame | None = None) -> DataFrame:
    """(ft, fs, n_nodes, n_edges, sim): unique target blocks and edges that the pieces cover, over those of the target.

    An edge is covered if a link uses it ('matched'); with ``edges`` (the target's) it is enough that both its ends are
    matched ('induced').
    """
    nodes = pairs.groupBy(*KEY).agg(F.countDistinct("bt").alias("n_nodes"))
    if edges is None:
        used = links.select(*KEY, "bt", "ct").distinct().groupBy(*KEY).agg(F.count("*").alias("e"))
    else:
        ends = pairs.select(*KEY, "bt").distinct()
        used = ends.join(edges.select(F.col("src").alias("bt"), F.col("dst").alias("ct")), "bt").join(ends.withColumnRenamed("bt", "ct"), [*KEY, "ct"]).groupBy(*KEY).agg(F.count("*").alias("e"))
    both = nodes.join(used, KEY, "left").select(*KEY, "n_nodes", F.coalesce("e", F.lit(0)).cast("long").alias("n_edges"))
    size = functions.select(F.col("fn_id").alias("ft"), (F.col("n_blocks") + F.col("n_edges")).alias("size"))
    return both.join(size, "ft").select(*KEY, "n_nodes", "n_edges", F.round((F.col("n_nodes") + F.col("n_edges")) / F.col("size"), 6).alias("sim"))


def top(sims: DataFrame, k: int | None = 10) -> DataFrame:
    """Repository functions by similarity; ties to the smaller id."""
    ranked = sims.withColumn("rnk", F.row_number().over(Window.partitionBy("ft").orderBy(F.desc("sim"), "fs")).cast("long"))
    return ranked if k is None else ranked.where(F.col("rnk") <= k)
