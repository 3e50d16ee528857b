"""Label-preserving subgraph isomorphism, as a contrast to the search for shared pieces."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import materialize


def path_embeddings(tb: DataFrame, te: DataFrame, sb: DataFrame, se: DataFrame) -> DataFrame:
    """Embeddings of the three-block paths of every target: a join for each edge, then injectivity."""
    form = lambda b, name: b.select(F.col("block_id").alias(name), F.col("form").alias(f"f_{name}"))
    first, second = te.select(F.col("fn_id").alias("ft"), F.col("src").alias("v1"), F.col("dst").alias("v2")), te.select(F.col("src").alias("v2"), F.col("dst").alias("v3"))
    paths = first.join(second, "v2").where("v1 <> v2 and v2 <> v3 and v1 <> v3")
    for v in ("v1", "v2", "v3"):
        paths = paths.join(form(tb, v), v)
    start = sb.select(F.col("block_id").alias("w1"), F.col("form").alias("f_v1"), F.col("fn_id").alias("fs"))
    got = paths.join(start, "f_v1")
    for w, nxt in (("w1", "w2"), ("w2", "w3")):
        got = got.join(se.select(F.col("src").alias(w), F.col("dst").alias(nxt)), w)
        got = got.join(sb.select(F.col("block_id").alias(nxt), F.col("form").alias(f"f_v{nxt[1]}")), [nxt, f"f_v{nxt[1]}"])
    return got.where("w1 <> w2 and w2 <> w3 and w1 <> w3").select("ft", "fs", "v1", "v2", "v3", "w1", "w2", "w3")


def connected_subsets(nodes: list[int], edges: set[tuple[int, int]]) -> list[tuple[int, ...]]:
    out = []
    for size in range(1, len(nodes) + 1):
        for some in combinations(sorted(nodes), size):
            seen, todo = {some[0]}, [some[0]]
            while todo:
                u = todo.pop()
                for v in some:
                    if v not in seen and ((u, v) in edges or (v, u) in edges):
                        seen.add(v)
                        todo.append(v)
            if len(seen) == size:
                out.append(some)
    return out


def patterns(blocks: DataFrame, edges: DataFrame, most: int = 5, limit: int = 6) -> DataFrame:
    """Connected subgraphs (ft, pid, vs) of up to ``most`` blocks of targets of at most ``limit``: every vertex but the first
    has an edge with an earlier one."""
    small = blocks.groupBy(F.col("fn_id").alias("ft")).agg(F.array_sort(F.collect_list("block_id")).alias("nodes")).where(F.size("nodes") <= limit)
    both = small.join(edges.groupBy(F.col("fn_id").alias("ft")).agg(F.collect_list(F.struct("src", "dst")).alias("edges")), "ft", "left")

    def run(frames):
        for f in frames:
            rows = []
            for ft, nodes, es in zip(f["ft"], f["nodes"], f["edges"]):
                links = {(e["src"], e["dst"]) for e in es} if es is not None else set()
                for some in connected_subsets(list(nodes), links):
                    if len(some) <= most:
                        order, rest = [some[0]], list(some[1:])
                        while rest:
                            nxt = next(v for v in rest if any((u, v) in links or (v, u) in links for u in order))
                            order.append(nxt)
                            rest.remove(nxt)
                        rows.append((ft, ":".join(map(str, some)), order))
            yield pd.DataFrame(rows, columns=["ft", "pid", "vs"])

    return both.mapInPandas(run, "ft long, pid string, vs array<long>")


def embeddings(wanted: DataFrame, tb: DataFrame, te: DataFrame, sb: DataFrame, se: DataFrame, most: int = 5) -> DataFrame:
    """Label-preserving embeddings (ft, pid, fs, vs, ws) of patterns (ft, pid, vs) of any shape: two equi-joins for each vertex, then
    the edges between chosen vertices are counted. Blocks need ``form``; no block is used twice."""
    pairs = te.where("src <> dst").select(F.col("src"), F.col("dst")).distinct()
    both = pairs.select(F.col("src").alias("u"), F.col("dst").alias("v"), F.lit(True).alias("out")).unionByName(pairs.select(F.col("dst").alias("u"), F.col("src").alias("v"), F.lit(False).alias("out")))
    sides = se.where("src <> dst").select("src", "dst").distinct()
    ways = sides.select(F.col("src").alias("x"), F.col("dst").alias("y"), F.lit(True).alias("out")).unionByName(sides.select(F.col("dst").alias("x"), F.col("src").alias("y"), F.lit(False).alias("out")))
    label = tb.select(F.col("block_id").alias("v"), "form")
    spot = sb.where("form <> ''").select(F.col("block_id").alias("y"), F.col("fn_id").alias("fs"), "form")
    # the edge by which each vertex is reached, the earliest in order
    place = wanted.select("pid", "ft", F.size("vs").alias("m"), F.posexplode("vs").alias("i", "v"))
    earlier = place.select("pid", "ft", F.col("i").alias("j"), F.col("v").alias("u"))
    via = place.where("i > 0").join(earlier, ["pid", "ft"]).where("j < i").join(both, ["u", "v"]).groupBy("pid", "ft", "i", "v").agg(F.min(F.struct("j", "out")).alias("e")).join(label, "v")
    via = materialize(via.select("pid", "ft", "i", "e.j", "e.out", "form"))
    start = place.where("i = 0").join(label, "v").join(spot, "form")
    state = materialize(start.select("pid", "ft", "m", "fs", F.array("y").alias("ws")))
    done = state.where("m = 1")
    for i in range(1, most):
        step = state.where(F.col("m") > i).join(via.where(F.col("i") == i), ["pid", "ft"]).withColumn("x", F.element_at("ws", F.col("j") + 1))
        state = step.join(ways, ["x", "out"]).join(spot, ["y", "fs", "form"]).where(~F.array_contains("ws", F.col("y")))
        state = materialize(state.select("pid", "ft", "m", "fs", F.concat("ws", F.array("y")).alias("ws")))
        done = done.unionByName(state.where(F.col("m") == i + 1))
    inner = place.join(earlier, ["pid", "ft"]).join(pairs.select(F.col("src").alias("u"), F.col("dst").alias("v")), ["u", "v"])
    inner = inner.groupBy("pid", "ft").agg(F.collect_set(F.struct((F.col("j") + 1).alias("p"), (F.col("i") + 1).alias("q"))).alias("es"))
    full = done.join(wanted.select("pid", "ft", "vs"), ["pid", "ft"]).join(inner, ["pid", "ft"], "left").withColumn("n", F.coalesce(F.size("es"), F.lit(0)))
    lone = full.where("es is null")
    checked = full.where("es is not null").select("pid", "ft", "fs", "vs", "ws", "n", F.explode("es").alias("e"))
    checked = checked.select("pid", "ft", "fs", "vs", "ws", "n", F.element_at("ws", F.col("e.p")).alias("src"), F.element_at("ws", F.col("e.q")).alias("dst")).join(sides, ["src", "dst"])
    checked = checked.groupBy("pid", "ft", "fs", "vs", "ws", "n").agg(F.count("*").alias("had")).where("had = n")
    return checked.select("ft", "pid", "fs", "vs", "ws").unionByName(lone.select("ft", "pid", "fs", "vs", "ws"))


def reduced_search(tb: DataFrame, te: DataFrame, sb: DataFrame, se: DataFrame, most: int = 5, limit: int = 6) -> DataFrame:
    """The search as isomorphism queries: every connected subgraph of each small target is issued. (ft, fs, largest, n_subgraphs)."""
    found = embeddings(materialize(patterns(tb, te, most, limit)), tb, te, sb, se, most)
    return found.groupBy("ft", "fs").agg(F.max(F.size("vs")).cast("long").alias("largest"), F.countDistinct("pid").alias("n_subgraphs"))


def all_subgraphs(blocks: DataFrame, edges: DataFrame, limit: int) -> DataFrame:
    """(fn_id, size, n_subgraphs) of functions of at most ``limit`` blocks; exponential, hence the limit."""
    small = blocks.groupBy("fn_id").agg(F.array_sort(F.collect_list("block_id")).alias("nodes")).where(F.size("nodes") <= limit)
    both = small.join(edges.groupBy("fn_id").agg(F.collect_list(F.struct("src", "dst")).alias("edges")), "fn_id", "left")

    def run(frames):
        for f in frames:
            rows = []
            for fn, nodes, es in zip(f["fn_id"], f["nodes"], f["edges"]):
                found = connected_subsets(list(nodes), {(e["src"], e["dst"]) for e in es} if es is not None else set())
                for size in sorted({len(x) for x in found}):
                    rows.append((fn, size, sum(len(x) == size for x in found)))
            yield pd.DataFrame(rows, columns=["fn_id", "size", "n_subgraphs"])

    return both.mapInPandas(run, "fn_id long, size int, n_subgraphs long")
