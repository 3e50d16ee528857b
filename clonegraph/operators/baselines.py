"""Twelve other approaches behind one interface: search(targets, repo) gives (ft, fs, score).

``targets`` and ``repo`` are Graphs of functions. Feature approaches differ in the bag they build for a
function; scores are idf-weighted cosines of bags, from an equi-join on features.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hyperplanes
from ..functions import text as T
from ..plans.choose import BROADCAST_ROWS
from ..plans.storage import materialize
from .joins import small_side


@dataclass
class Graphs:
    """Blocks with normalised ``tokens``, and edges; ``tokens`` (fn_id, tokens) of whole functions, if they can be had without a shuffle."""

    blocks: DataFrame
    edges: DataFrame
    tokens: DataFrame | None = None


def mnemonics(g: Graphs) -> DataFrame:
    """(fn_id, tokens): the function's tokens in block order."""
    if g.tokens is not None:
        return g.tokens
    rows = g.blocks.groupBy("fn_id").agg(F.array_sort(F.collect_list(F.struct("pos", "tokens"))).alias("b"))
    return rows.select("fn_id", F.flatten(F.transform("b", lambda x: x["tokens"])).alias("tokens"))


def bag(df: DataFrame, feature: Column) -> DataFrame:
    return df.select("fn_id", F.explode(feature).alias("feature")).groupBy("fn_id", "feature").agg(F.count("*").alias("w"))


def ngram(g: Graphs, n: int = 3) -> DataFrame:
    return bag(mnemonics(g), F.transform(T.ngrams(F.col("tokens"), n), lambda x: F.concat(F.lit("n:"), x)))


def nperm(g: Graphs, n: int = 3) -> DataFrame:
    return bag(mnemonics(g), F.transform(T.ngrams(F.col("tokens"), n, False), lambda x: F.concat(F.lit("p:"), x)))


#: For each of the six orders of three vertices, where each bit of the code goes.
_PLACES = [("a", "b"), ("b", "a"), ("a", "c"), ("c", "a"), ("b", "c"), ("c", "b")]


def canonical(code: int) -> int:
    """The least code over all orders of the vertices."""
    from itertools import permutations

    best = code
    for order in permutations("abc"):
        to = dict(zip("abc", order))
        best = min(best, sum(1 << _PLACES.index((to[u], to[v])) for i, (u, v) in enumerate(_PLACES) if code >> i & 1))
    return best


CANONICAL = [canonical(c) for c in range(64)]


def triples(fn: np.ndarray, src: np.ndarray, dst: np.ndarray, most: int = 1 << 20):
    """Connected triples of distinct blocks, in parts of about ``most``, from all edges (numbered functions) without loops.

    First the nodes (function and block of each, in order) and their numbers of edges; then parts (a, b, c, code): places of
    three nodes in order, and their inner edges as a code of six bits. Three blocks are met at the one that touches both
    others; if all touch each other, they count at the least only.
    """
    order = np.lexsort((np.append(src, dst), np.append(fn, fn)))
    f, v = np.append(fn, fn)[order], np.append(src, dst)[order]
    new = np.append(True, (f[1:] != f[:-1]) | (v[1:] != v[:-1]))[: len(v)]
    node = np.empty(len(v), np.int64)
    node[order] = np.cumsum(new) - 1
    n = int(new.sum())
    x, y = node[: len(src)], node[len(src) :]
    yield f[new], v[new], np.bincount(node, minlength=n)
    keys = np.unique(x * n + y)
    both = np.unique(np.append(keys, keys % n * n + keys // n)) if n else keys
    u, w = both // max(n, 1), both % max(n, 1)
    more = np.searchsorted(u, u, "right") - np.arange(len(u)) - 1  # later neighbours of the same node
    done = np.append(0, np.cumsum(more))

    def has(p, q):
        k = p * n + q
        at = np.minimum(np.searchsorted(keys, k), len(keys) - 1)
        return keys[at] == k

    lo = 0
    while lo < len(u):
        hi = max(lo + 1, int(np.searchsorted(done, done[lo] + most, "right")) - 1)
        left = np.repeat(np.arange(lo, hi), more[lo:hi])
        right = left + 1 + np.arange(len(left)) - (done[left] - done[lo])
        m, p, q = u[left], w[left], w[right]
        a, c = np.minimum(m, p), np.maximum(m, q)
        b = m + p + q - a - c
        once = (m == a) | ~(has(p, q) | has(q, p))
        a, b, c = a[once], b[once], c[once]
        code = sum(has(*ends).astype(np.int64) << i for i, ends in enumerate(((a, b), (b, a), (a, c), (c, a), (b, c), (c, b))))
        yield a, b, c, code
        lo = hi


def connected_sets(g: Graphs, k: int) -> DataFrame:
    """(fn_id, vs): the connected sets of k distinct blocks, each grown by a neighbour from the sets of k - 1."""
    e = g.edges.where("src <> dst").select("fn_id", "src", "dst")
    und = materialize(e.select("fn_id", F.col("src").alias("u"), F.col("dst").alias("v")).unionByName(e.select("fn_id", F.col("dst").alias("u"), F.col("src").alias("v"))).distinct())
    sets = und.where("u < v").select("fn_id", F.array("u", "v").alias("vs"))
    for _ in range(k - 2):
        grown = sets.select("fn_id", "vs", F.explode("vs").alias("u")).join(und, ["fn_id", "u"]).where(~F.array_contains("vs", F.col("v")))
        sets = materialize(grown.select("fn_id", F.array_sort(F.concat("vs", F.array("v"))).alias("vs")).distinct())
    return sets


def canonical_of(code: int, k: int) -> int:
    """The least code over all orders of k vertices; bit i * k + j is the edge from the i-th to the j-th."""
    from itertools import permutations

    edges = [(i, j) for i in range(k) for j in range(k) if code >> (i * k + j) & 1]
    return min(sum(1 << (to[i] * k + to[j]) for i, j in edges) for to in permutations(range(k)))


def graphlet_of(g: Graphs, k: int) -> DataFrame:
    """Counts of connected shapes of k blocks (3 to 5), by canonical form; a worker finds each code's form once."""
    sets = connected_sets(g, k)
    ends = [(i, j) for i in range(k) for j in range(k) if i != j]
    spots = F.explode(F.array(*[F.struct(F.col("vs")[i].alias("src"), F.col("vs")[j].alias("dst"), F.lit(1 << (i * k + j)).alias("bit")) for i, j in ends]))
    e = g.edges.select("fn_id", "src", "dst").distinct()
    coded = sets.select("fn_id", "vs", spots.alias("s")).select("fn_id", "vs", "s.*").join(e, ["fn_id", "src", "dst"]).groupBy("fn_id", "vs").agg(F.sum("bit").alias("code"))
    counted = coded.groupBy("fn_id", "code").agg(F.count("*").alias("w"))

    @F.pandas_udf("long")
    def form(codes: pd.Series) -> pd.Series:
        known = {c: canonical_of(int(c), k) for c in codes.unique()}
        return codes.map(known)

    return counted.select("fn_id", F.concat(F.lit(f"t{k}:"), form("code").cast("string")).alias("feature"), "w").groupBy("fn_id", "feature").agg(F.sum("w").alias("w"))


def colour(tokens: Column) -> Column:
    """Content class of a block: the sorted set of its words' first letters, folded to a digit."""
    return F.when(F.size(tokens) == 0, F.lit("0")).otherwise(F.substring(F.md5(F.array_join(F.array_sort(F.array_distinct(F.transform(tokens, lambda t: F.substring(t, 1, 1)))), "")), 1, 1))


def graphlets(g: Graphs, kinds: str) -> DataFrame:
    """Counts of connected three-block shapes (kind t), with the number of edges that leave or enter the triple, up to three
    (kind e), and with the sorted content classes of the three blocks (kind c).

    A function's edges lie together after ``text_edges``, so they become one row; triples are made and counted in the worker.
    """
    rows = g.edges.where("src <> dst").groupBy("fn_id").agg(F.collect_list("src").alias("src"), F.collect_list("dst").alias("dst"))
    if "c" in kinds:
        own = g.blocks.select("fn_id", "block_id", colour(F.col("tokens")).alias("colour"))
        own = own.groupBy("fn_id").agg(F.sort_array(F.collect_list(F.struct("block_id", "colour"))).alias("own"))
        rows = rows.join(own, "fn_id").select("fn_id", "src", "dst", F.col("own.block_id").alias("block"), F.array_join("own.colour", "").alias("colour"))

    def run(batches):
        shapes = np.array(CANONICAL)
        for batch in batches:
            src, dst = batch.column(1), batch.column(2)
            fn = np.repeat(np.arange(batch.num_rows), src.value_lengths().to_numpy())
            parts = triples(fn, src.flatten().to_numpy(), dst.flatten().to_numpy())
            owner, block, degree = next(parts)
            tint = None
            if "c" in kinds:
                of = np.repeat(np.arange(batch.num_rows), batch.column(3).value_lengths().to_numpy())
                known = batch.column(3).flatten().to_numpy()
                letters = np.array([int(x, 16) for x in "".join(batch.column(4).to_pylist())], np.int64)
                at = np.lexsort((np.append(block, known), np.append(owner, of)))
                # every node of an edge is a block, and lies beside its own block in this order
                place = np.empty(len(at), np.int64)
                place[at] = np.arange(len(at))
                tint = letters[at[place[: len(block)] + 1] - len(block)]
            found: dict[str, list] = {k: [] for k in kinds}
            for a, b, c, code in parts:
                key = owner[a] * 64 + shapes[code]
                for k in kinds:
                    if k == "e":
                        x = key * 4 + np.minimum(3, degree[a] + degree[b] + degree[c] - 2 * np.bitwise_count(code).astype(np.int64))
                    elif k == "c":
                        t = np.sort(np.stack([tint[a], tint[b], tint[c]]), axis=0)
                        x = key * 4096 + t[0] * 256 + t[1] * 16 + t[2]
                    else:
                        x = key
                    found[k].append(np.stack(np.unique(x, return_counts=True)))
            for k, some in found.items():
                if not some:
                    continue
                x, w = np.concatenate(some, axis=1)
                x, at = np.unique(x, return_inverse=True)
                w = np.bincount(at, weights=w, minlength=len(x)).astype(np.int64)
                width = {"t": 1, "e": 4, "c": 4096}[k]
                key, rest = (x // width).tolist(), (x % width).tolist()
                tail = {"t": lambda r: "", "e": lambda r: f":{r}", "c": lambda r: f":{r:03x}"}[k]
                names = [f"{k}:{i % 64}{tail(r)}" for i, r in zip(key, rest)]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array([i // 64 for i in key], pa.int64())), pa.array(names, pa.string()), pa.array(w)], names=["fn_id", "feature", "w"])

    return materialize(rows.mapInArrow(run, "fn_id long, feature string, w long"))  # a few rows for each function, read three times


def graphlet(g: Graphs) -> DataFrame:
    """Counts of connected three-block shapes."""
    return graphlets(g, "t")


def graphlet_extended(g: Graphs) -> DataFrame:
    """The same with the number of edges that leave or enter the triple, up to three."""
    return graphlets(g, "e")


def graphlet_coloured(g: Graphs) -> DataFrame:
    """The same with the sorted content classes of the three blocks."""
    return graphlets(g, "c")


def mix_graph(g: Graphs) -> DataFrame:
    return graphlets(g, "tec")


def mix_gram(g: Graphs) -> DataFrame:
    return ngram(g).unionByName(nperm(g))


def constants(g: Graphs) -> DataFrame:
    """Numbers and capitalised words of the raw text."""
    found = F.regexp_extract_all("raw", F.lit(r"[0-9]+|[A-Z][a-z]+"), F.lit(0))
    return bag(g.blocks.select("fn_id", "raw"), F.transform(found, lambda x: F.concat(F.lit("k:"), x)))


def score(targets: DataFrame, repo: DataFrame, n_repo: int) -> DataFrame:
    """idf-weighted cosine of bags: (ft, fs, score), both ways of counting rounded to 6 digits."""
    idf = repo.groupBy("feature").agg((F.log((F.lit(n_repo) + 1.0) / F.count("*")) + 0.0).alias("idf"))
    weigh = lambda b: b.join(idf, "feature").select("fn_id", "feature", (F.col("w") * F.col("idf")).alias("x"))
    t, s = weigh(targets), weigh(repo)
    norm = lambda b, c: b.groupBy(F.col("fn_id").alias(c)).agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias(f"n{c}"))
    dots = t.select(F.col("fn_id").alias("ft"), "feature", F.col("x").alias("y")).join(s.select(F.col("fn_id").alias("fs"), "feature", F.col("x").alias("z")), "feature").groupBy("ft", "fs").agg(F.sum(F.col("y") * F.col("z")).alias("dot"))
    both = dots.join(norm(t, "ft"), "ft").join(norm(s, "fs"), "fs")
    return both.select("ft", "fs", F.round(F.col("dot") / F.nullif(F.col("nft") * F.col("nfs"), F.lit(0.0)), 6).alias("score")).where("score > 0")


FEATURES = {"ngram": ngram, "nperm": nperm, "graphlet": graphlet, "graphlet_ext": graphlet_extended, "graphlet_col": graphlet_coloured, "mix_graph": mix_graph, "mix_gram": mix_gram, "constant": constants}


def by_features(name: str, targets: Graphs, repo: Graphs, n_repo: int) -> DataFrame:
    return score(FEATURES[name](targets), FEATURES[name](repo), n_repo)


def composite(targets: Graphs, repo: Graphs, n_repo: int, share: float = 0.5) -> DataFrame:
    """n-grams and n-perms weighted against graphlets."""
    a = by_features("mix_gram", targets, repo, n_repo).select("ft", "fs", F.col("score").alias("a"))
    b = by_features("graphlet", targets, repo, n_repo).select("ft", "fs", F.col("score").alias("b"))
    both = a.join(b, ["ft", "fs"], "full")
    return both.select("ft", "fs", (F.round(F.round(1e6 * (share * F.coalesce("a", F.lit(0.0)) + (1 - share) * F.coalesce("b", F.lit(0.0))), 1)) / 1e6).alias("score"))


def regions(g: Graphs, size: int = 10, step: int = 5) -> DataFrame:
    """Sliding windows over a function's tokens: (fn_id, region, tokens); a shorter function is one region."""
    m = mnemonics(g).where(F.size("tokens") > 0)
    last = F.greatest(F.lit(0), F.size("tokens") - size)
    # cut before they become rows: a row for each window must not carry the tokens of its whole function
    cut = F.transform(F.sequence(F.lit(0), last, F.lit(step)), lambda at: F.slice("tokens", at + 1, F.lit(size)))
    return m.select("fn_id", F.posexplode(cut).alias("region", "tokens")).select("fn_id", F.col("region").cast("long"), "tokens")


def _covered(hits: DataFrame, targets: DataFrame) -> DataFrame:
    """Share of a target's regions that some region of the other function matches."""
    total = targets.groupBy(F.col("fn_id").alias("ft")).agg(F.count("*").alias("m"))
    return hits.select("ft", "fs", "rt").distinct().groupBy("ft", "fs").agg(F.count("*").alias("n")).join(total, "ft").select("ft", "fs", F.round(F.col("n") / F.col("m"), 6).alias("score"))


def region_lsh(targets: Graphs, repo: Graphs, k: int = 12, tables: int = 2) -> DataFrame:
    """Regions that agree in a table of fixed hyperplane hashes."""
    from .fixed_lsh import banded

    def keyed(r):
        return banded(r.select(F.struct("fn_id", "region").alias("id"), hyperplanes.signature(F.col("tokens"), k * tables).alias("sig")), tables, k)

    rt, rs = regions(targets), regions(repo)
    a = keyed(rt).select(F.col("id.fn_id").alias("ft"), F.col("id.region").alias("rt"), "t", "key")
    b = keyed(rs).select(F.col("id.fn_id").alias("fs"), "t", "key")  # a function's keys lie together: hits are told apart where they are made
    return _covered(small_side(b, materialize(a), ["t", "key"], BROADCAST_ROWS), rt)


def feature_pairs(targets: Graphs, repo: Graphs, shared: int = 6) -> DataFrame:
    """Regions that share at least so many feature pairs; features count where they pass their median over all regions."""
    rt, rs = regions(targets), regions(repo)
    counted = F.transform(F.array_distinct("tokens"), lambda t: F.struct(t.alias("feature"), F.size(F.filter("tokens", lambda u: u == t)).alias("w")))
    long = lambda r: r.select("fn_id", "region", F.explode(counted).alias("c")).select("fn_id", "region", "c.*")
    t, s = long(rt), long(rs)
    # only features of a target can be shared; the median is above one only where not more than half of the counts are one
    own = materialize(t.select("feature").distinct())
    kept = small_side(s, own, ["feature"], BROADCAST_ROWS)
    seen = materialize(kept.groupBy("feature").agg(F.count("*").alias("n"), F.count_if(F.col("w") == 1).alias("n1")))
    high = seen.where(2 * F.col("n1") <= F.col("n")).select("feature")
    mid = materialize(small_side(kept, high, ["feature"], BROADCAST_ROWS).groupBy("feature").agg(F.median("w").alias("mid")))

    def on(r, x):
        """Regions with their features that count: those of the repository but the few that stay below their median."""
        low = materialize(small_side(x, mid, ["feature"], BROADCAST_ROWS).where("w < mid").groupBy("fn_id", "region").agg(F.collect_set("feature").alias("low")))
        few = low.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
        both = r.join(F.broadcast(low) if few else low, ["fn_id", "region"], "left")
        return both.select("fn_id", "region", F.array_sort(F.array_except(F.array_distinct("tokens"), F.coalesce("low", F.array().cast("array<string>")))).alias("f"))

    need = next(m for m in range(2, shared + 3) if m * (m - 1) // 2 >= shared)  # so many shared features make that many pairs

    def pairs(x):
        combos = F.flatten(F.transform("f", lambda a, i: F.transform(F.filter("f", lambda b: b > a), lambda b: F.xxhash64(a, b))))
        return x.select("fn_id", "region", "f", F.explode(combos).alias("pair"))

    known = materialize(t.join(seen.select("feature"), "feature").groupBy("fn_id", "region").agg(F.array_sort(F.collect_set("feature")).alias("tokens")))
    weighed = t.join(mid, "feature").where("w < mid").groupBy("fn_id", "region").agg(F.collect_set("feature").alias("low"))
    mine = known.join(weighed, ["fn_id", "region"], "left").select("fn_id", "region", F.array_except("tokens", F.coalesce("low", F.array().cast("array<string>"))).alias("f"))
    a = materialize(pairs(mine).select(F.col("fn_id").alias("ft"), F.col("region").alias("rt"), F.col("f").alias("g"), "pair"))
    # two regions meet in any shared pair and are then compared whole, so neither pairs nor hits are counted over the cluster
    b = pairs(on(rs, kept)).select(F.col("fn_id").alias("fs"), "f", "pair")
    hits = small_side(b, a, ["pair"], 4 * BROADCAST_ROWS).where(F.size(F.array_intersect("f", "g")) >= need)
    return _covered(hits, rt)


def tracelets(g: Graphs) -> DataFrame:
    """Paths of three blocks as strings of one letter a token class: (fn_id, p, code)."""
    e = g.edges.where("src <> dst").select("fn_id", "src", "dst").distinct()
    two = e.select("fn_id", F.col("src").alias("a"), F.col("dst").alias("b")).join(e.select("fn_id", F.col("src").alias("b"), F.col("dst").alias("c")), ["fn_id", "b"])
    letters = g.blocks.select(F.col("block_id").alias("v"), F.array_join(F.transform("tokens", lambda t: F.substring(F.md5(t), 1, 1)), "").alias("s"))
    for v in ("a", "b", "c"):
        two = two.join(letters.select(F.col("v").alias(v), F.col("s").alias(f"s{v}")), v)
    return two.select("fn_id", F.concat("sa", F.lit("/"), "sb", F.lit("/"), "sc").alias("code"))


def tracelet(targets: Graphs, repo: Graphs, least: float = 0.8) -> DataFrame:
    """Share of a target's tracelets with an aligned one: edit similarity at the threshold.

    Codes of lengths n and m align within d = (1 - least) * max(n, m) edits. A repository code of m letters is cut into one
    piece more than the most edits it may take; with d edits one piece is untouched and shifted by d places at most, so a
    target code holds it there. Codes stand for all functions that have them, so each two codes are compared once.
    """
    t = tracelets(targets).distinct().select(F.col("fn_id").alias("ft"), F.col("code").alias("x"))
    s = tracelets(repo).distinct().select(F.col("fn_id").alias("fs"), F.col("code").alias("y"))
    # rounding must not lose a length or an edit
    edits = lambda m: F.floor((1 - least) * m / least + 1e-9).cast("int")
    codes = s.select("y").distinct().withColumn("m", F.length("y")).withColumn("d", edits(F.col("m")))
    cut = lambda i: F.floor(i * F.col("m") / (F.col("d") + 1)).cast("int")
    pieces = F.transform(F.sequence(F.lit(0), "d"), lambda i: F.struct(cut(i).alias("at"), F.substring(F.col("y"), cut(i) + 1, cut(i + 1) - cut(i)).alias("piece")))
    held = materialize(codes.select("y", "m", "d", F.explode(pieces).alias("p")).select("y", "m", "d", "p.*"))
    own = t.select("x").distinct().withColumn("n", F.length("x"))
    near_length = lambda: (F.col("n") >= least * F.col("m") - 1e-9) & (F.col("m") >= least * F.col("n") - 1e-9)
    # where a code of each length looks for pieces, and how long they are
    looks = held.select("m", "d", "at", F.length("piece").alias("w")).distinct()
    spots = own.select("n").distinct().join(looks, near_length())
    spots = spots.select("n", "m", "at", "w", F.explode(F.sequence(F.greatest(F.lit(0), F.col("at") - F.col("d")), F.col("at") + F.col("d"))).alias("o")).where(F.col("o") + F.col("w") <= F.col("n"))
    seen = own.join(spots, "n").select("x", "m", "at", F.expr("substring(x, o + 1, w)").alias("piece")).distinct()
    met = seen.join(held.select("y", "m", "at", "piece"), ["m", "at", "piece"]).select("x", "y").distinct()
    alike = met.where(1 - F.levenshtein("x", "y") / F.greatest(F.length("x"), F.length("y")) >= least)
    near = t.join(alike, "x").join(s, "y")
    total = t.groupBy("ft").agg(F.count("*").alias("m"))
    return near.select("ft", "fs", "x").distinct().groupBy("ft", "fs").agg(F.count("*").alias("n")).join(total, "ft").select("ft", "fs", F.round(F.col("n") / F.col("m"), 6).alias("score"))


def rank(scores: DataFrame, k: int = 10) -> DataFrame:
    return scores.withColumn("rnk", F.row_number().over(Window.partitionBy("ft").orderBy(F.desc("score"), "fs")).cast("long")).where(F.col("rnk") <= k)
