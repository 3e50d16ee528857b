"""Clone pairs to connected subgraph clones, for many targets at once: the key is (ft, fs)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components

KEY = ["ft", "fs"]
GROUP_LIMIT = 20000


def seed(pairs: DataFrame) -> DataFrame:
    """Each pair as a list of one graph of one pair, keyed by target and repository function."""
    return pairs.select(*KEY, F.array(F.array(F.struct("bt", "bs"))).alias("graphs"))


def pair_links(pairs: DataFrame, et: DataFrame, es: DataFrame, orientation: str = "same") -> DataFrame:
    """Adjacent pairs (ft, fs, bt, bs, ct, cs): an edge bt to ct in the target and bs to cs in the repository function.

    Graphs are sparse, so three equi-joins replace the comparison of all pairs with all. 'same' and
    'forward' list edges that run the same way on both sides (merging reads them both ways or one
    way); 'any' takes reversed ones too.
    """
    t = et.select("src", "dst")
    s = es.select("src", "dst")
    if orientation == "any":
        s = s.unionByName(s.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    step = pairs.select(*KEY, "bt", "bs").join(t.select(F.col("src").alias("bt"), F.col("dst").alias("ct")), "bt").join(s.select(F.col("src").alias("bs"), F.col("dst").alias("cs")), "bs")
    return step.join(pairs.select(*KEY, F.col("bt").alias("ct"), F.col("bs").alias("cs")), [*KEY, "ct", "cs"]).select(*KEY, "bt", "bs", "ct", "cs").distinct()


def _ids(df: DataFrame, bt: str = "bt", bs: str = "bs"):
    return F.struct("ft", "fs", F.col(bt).alias("bt"), F.col(bs).alias("bs"))


def merge(pairs: DataFrame, links: DataFrame) -> DataFrame:
    """Connected subgraphs whatever the order of pairs: (ft, fs, bt, bs, sg), sg the piece's least (bt, bs).

    A pair without links is a piece by itself and never leaves the JVM. Linked groups of up to GROUP_LIMIT links are
    solved by union-find, many in a batch; larger ones by contraction over the cluster. Nothing is dropped.
    """
    large = links.groupBy(*KEY).agg(F.count("*").alias("m")).where(F.col("m") > GROUP_LIMIT).select(*KEY)
    some = large.limit(1).count() > 0
    near = links.join(large, KEY, "left_anti") if some else links
    solved = near.repartition(*KEY).sortWithinPartitions(*KEY).select(*KEY, "bt", "bs", "ct", "cs").mapInArrow(_solve, "ft long, fs long, bt long, bs long, top_bt long, top_bs long")
    if some:
        solved = solved.unionByName(merge_large(links.join(large, KEY, "left_semi").select(*KEY, F.explode(F.array(F.struct("bt", "bs"), F.struct(F.col("ct").alias("bt"), F.col("cs").alias("bs")))).alias("p")).select(*KEY, "p.bt", "p.bs").distinct(), links.join(large, KEY, "left_semi")))
    top = F.struct(F.coalesce("top_bt", "bt").alias("top_bt"), F.coalesce("top_bs", "bs").alias("top_bs"))
    return pairs.select(*KEY, "bt", "bs").join(solved, [*KEY, "bt", "bs"], "left").select(*KEY, "bt", "bs", top.alias("sg"))


def _solve(batches):
    """Union-find over the links of whole groups, which lie one after another."""
    import pyarrow as pa

    def solved(rows):
        root: dict[tuple, tuple] = {}

        def find(x):
            while root[x] != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        for t, s, a, b, c, d in rows:
            x, y = (t, s, a, b), (t, s, c, d)
            x, y = find(root.setdefault(x, x)), find(root.setdefault(y, y))
            if x != y:
                root[max(x, y)] = min(x, y)
        found = [(*x, *find(x)[2:]) for x in root]
        return pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], pa.int64()) for i in range(6)], names=["ft", "fs", "bt", "bs", "top_bt", "top_bs"])

    held: list[tuple] = []
    for b in batches:
        held += zip(*(c.to_pylist() for c in b.columns))
        if held:  # the last group may go on in the next batch
            last = held[-1][:2]
            cut = len(held)
            while cut and held[cut - 1][:2] == last:
                cut -= 1
            if cut:
                yield solved(held[:cut])
                held = held[cut:]
    if held:
        yield solved(held)


def merge_large(pairs: DataFrame, links: DataFrame) -> DataFrame:
    """The same by contraction over the cluster, for groups of any size."""
    edges = links.select(_ids(links).alias("a"), _ids(links, "ct", "cs").alias("b"))
    tops = components(edges).select("node", "root")
    own = pairs.select(*KEY, "bt", "bs", _ids(pairs).alias("node")).join(tops, "node", "left")
    top = F.coalesce("root", "node")
    return own.select(*KEY, "bt", "bs", top["bt"].alias("top_bt"), top["bs"].alias("top_bs"))


def pairwise_fold(lists: list[list[set]], et: set, es: set) -> list[set]:
    """The reduce step as a fold in the given order: a graph of the second list joins the first graph it is linked with
    forwards and leaves its list; graphs of the first list never meet each other. Its answer depends on the order."""

    def joined(one: set, two: set) -> bool:
        return any((t1, t2) in et and (s1, s2) in es for t1, s1 in one for t2, s2 in two)

    done: list[set] = []
    for nxt in lists:
        if not done:
            done = [set(g) for g in nxt]
            continue
        waiting = [set(g) for g in nxt]
        for graph in done:
            for other in list(waiting):
                if joined(graph, other):
                    graph |= other
                    waiting.remove(other)
        done += waiting
    return done


def merge_pairwise(pairs: DataFrame, et: DataFrame, es: DataFrame) -> DataFrame:
    """The fold in the fixed order of (bt, bs): (ft, fs, bt, bs, sg). One group a task, bounded by a function pair's blocks."""
    inner = pairs.join(et.select("src", "dst", F.col("fn_id").alias("ft")), "ft").groupBy(*KEY).agg(F.collect_set(F.struct("src", "dst")).alias("te"))
    other = pairs.select(*KEY).distinct().join(es.select("src", "dst", F.col("fn_id").alias("fs")), "fs").groupBy(*KEY).agg(F.collect_set(F.struct("src", "dst")).alias("se"))
    lists = pairs.groupBy(*KEY).agg(F.array_sort(F.collect_set(F.struct("bt", "bs"))).alias("ps")).join(inner, KEY, "left").join(other, KEY, "left")

    def run(frames):
        for f in frames:
            out = []
            for ft, fs, ps, te, se in zip(f["ft"], f["fs"], f["ps"], f["te"], f["se"]):
                edges = [{(e["src"], e["dst"]) for e in x} if x is not None else set() for x in (te, se)]
                for g in pairwise_fold([[{(p["bt"], p["bs"])}] for p in ps], *edges):
                    top = min(g)
                    out += [(ft, fs, *p, *top) for p in sorted(g)]
            yield pd.DataFrame(out, columns=["ft", "fs", "bt", "bs", "top_bt", "top_bs"])

    got = lists.mapInPandas(run, "ft long, fs long, bt long, bs long, top_bt long, top_bs long")
    return got.select(*KEY, "bt", "bs", F.struct("top_bt", "top_bs").alias("sg"))


def injective(pairs: DataFrame, score: str = "cos") -> DataFrame:
    """Pairs that are the best of both their blocks within (ft, fs), by score and then ids."""
    from pyspark.sql import Window

    best = lambda a, b: F.row_number().over(Window.partitionBy(*KEY, a).orderBy(F.desc(score), b))
    return pairs.withColumn("i", best("bt", "bs")).withColumn("j", best("bs", "bt")).where("i = 1 and j = 1").drop("i", "j")
