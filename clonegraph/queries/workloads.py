"""The experiments on the given tables, and ablations of the method."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import text as T
from ..functions.schedule import build
from ..operators import baselines as BL
from ..operators import clones, fixed_lsh, forest, graphs, metrics, ranking, search, stats, truth
from ..plans.storage import materialize
from ..sources.tables import read
from . import measures as M
from . import parts as P
from . import SQL, query
from .core import clone_search
from .search import EXACT, FOREST, NORM, SIGS, points, sigs, vector_knn


@query(f"WITH {P.DB}, {M.TRUTH}, b AS (SELECT fn_id, count(*) AS b FROM db GROUP BY 1), t AS (SELECT ft, count(*) AS c FROM truth GROUP BY 1) SELECT source AS library, count(DISTINCT lang) AS branches, count(*) AS functions, CAST(sum(coalesce(b, 0)) AS BIGINT) AS blocks, CAST(sum(coalesce(c, 0)) AS BIGINT) AS clone_pairs FROM documents LEFT JOIN b ON b.fn_id = doc_id LEFT JOIN t ON t.ft = doc_id GROUP BY source")
def w_dataset(spark, d):
    docs = read(spark, d, "documents").select(F.col("doc_id").alias("fn_id"), "lang", "source")
    b = M.block_counts(spark, d).withColumnRenamed("v", "b")
    t = truth.degrees(read(spark, d, "documents")).withColumnRenamed("ft", "fn_id")
    return docs.join(b, "fn_id", "left").join(t, "fn_id", "left").groupBy(F.col("source").alias("library")).agg(F.countDistinct("lang").alias("branches"), F.count("*").alias("functions"), F.sum(F.coalesce("b", F.lit(0))).alias("blocks"), F.sum(F.coalesce("c", F.lit(0))).alias("clone_pairs"))


COUNTS = {"documents": f"(SELECT fn_id, count(*) AS v FROM ({P.blocks_sql('documents', 'doc_id')}) GROUP BY 1)", "benchmark": f"(SELECT fn_id, count(*) AS v FROM ({P.blocks_sql('benchmark', 'item_id')}) GROUP BY 1)", "conversations": "(SELECT conv_id, count(*) AS v FROM conversations GROUP BY 1)", "orders": "(SELECT l_orderkey, count(*) AS v FROM lineitem GROUP BY 1)"}


@query(" UNION ALL ".join(f"SELECT '{k}' AS corpus, count(*) AS functions, CAST(sum(v) AS BIGINT) AS blocks, round(median(v), 1) AS median, CAST(max(v) AS BIGINT) AS largest, round(avg(CASE WHEN v < 200 THEN 1 ELSE 0 END), 6) AS under_200 FROM {q}" for k, q in COUNTS.items()))
def w_block_counts(spark, d):
    parts = {"documents": M.block_counts(spark, d), "benchmark": P.item_blocks(spark, d).groupBy("fn_id").agg(F.count("*").alias("v")), "conversations": read(spark, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("v")), "orders": read(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("v"))}
    out = None
    for name, c in parts.items():
        one = c.agg(F.count("*").alias("functions"), F.sum("v").alias("blocks"), F.round(F.median("v"), 1).alias("median"), F.max("v").alias("largest"), F.round(F.avg(F.when(F.col("v") < 200, 1).otherwise(0)), 6).alias("under_200")).select(F.lit(name).alias("corpus"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {M.TRUTH}, c AS (SELECT sim AS v FROM truth) {M.EDF}")
def w_truth_edf(spark, d):
    return stats.edf(M.near_copies(spark, d).withColumnRenamed("sim", "v"), "v")


@query(f"{EXACT} SELECT CAST(least(floor(cos / 0.05), 19) AS BIGINT) AS bin, count(*) AS n FROM knn WHERE rnk = 20 AND cos >= 0 GROUP BY 1")
def w_density(spark, d):
    """Histogram of the cosine of the 20th neighbour: how uneven the space is."""
    return stats.histogram(vector_knn(spark, d, 20).where("rnk = 20"), "cos", 0, 1, 20)


@query(f"WITH {M.TRUTH}, {P.DB}, h AS (SELECT fn_id, md5(string_agg(raw, chr(10) ORDER BY pos)) AS h1, md5(string_agg({NORM}, chr(10) ORDER BY pos)) AS h2 FROM db GROUP BY 1) SELECT CASE WHEN sim = 1 THEN 'exact' ELSE 'inexact' END AS source_clone, count(*) AS n, round(avg(CASE WHEN x.h1 = y.h1 THEN 1 ELSE 0 END), 6) AS type1, round(avg(CASE WHEN x.h2 = y.h2 THEN 1 ELSE 0 END), 6) AS type2 FROM truth JOIN h x ON x.fn_id = ft JOIN h y ON y.fn_id = fs GROUP BY 1")
def w_inexact(spark, d):
    b = P.normed(P.doc_blocks(spark, d))
    whole = lambda c: F.md5(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", c))), lambda x: x[c]), "\n"))
    h = b.groupBy("fn_id").agg(whole("raw").alias("h1"), whole("norm").alias("h2"))
    x, y = (h.select(F.col("fn_id").alias(k), F.col("h1").alias(f"{k}1"), F.col("h2").alias(f"{k}2")) for k in ("ft", "fs"))
    share = lambda i: F.round(F.avg(F.when(F.col(f"ft{i}") == F.col(f"fs{i}"), 1).otherwise(0)), 6)
    return M.near_copies(spark, d).join(x, "ft").join(y, "fs").groupBy(F.when(F.col("sim") == 1, "exact").otherwise("inexact").alias("source_clone")).agg(F.count("*").alias("n"), share(1).alias("type1"), share(2).alias("type2"))


def methods(spark: SparkSession, d: str) -> dict[str, DataFrame]:
    """Scores of every approach for every document against all others."""
    b = materialize(P.normed(P.doc_blocks(spark, d)))
    e = materialize(graphs.text_edges(b))
    s = BL.Graphs(b, e)
    t = s
    n = read(spark, d, "documents").count()
    out = {"full": M.self_search(spark, d)}
    out |= {name: BL.by_features(name, t, s, n) for name in BL.FEATURES}
    out |= {"composite": BL.composite(t, s, n), "lsh_region": BL.region_lsh(t, s), "feature_pair": BL.feature_pairs(t, s), "tracelet": BL.tracelet(t, s)}
    return {k: v.where("ft <> fs") for k, v in out.items()}


@query()
def w_benchmark(spark, d):
    """(method, lib, auroc, aupr, map10) of the full method and all twelve baselines."""
    lib, universe = M.libraries(spark, d)
    true = materialize(M.near_copies(spark, d))
    out = None
    for name, scored in methods(spark, d).items():
        a = materialize(metrics.align(scored, true, lib))
        c = metrics.curve(a, universe)
        one = metrics.auroc(c).join(metrics.aupr(c), "lib").join(metrics.map_at(a), "lib", "left").select(F.lit(name).alias("method"), "lib", "auroc", "aupr", "map10")
        out = one if out is None else out.unionByName(one)
    return out


@query()
def avg_modes(spark, d):
    """Averages over libraries: unfinished as 0, of the finished, and the best per library."""
    w = materialize(w_benchmark(spark, d))
    return metrics_average(w)


def metrics_average(w: DataFrame) -> DataFrame:
    parts = [w.groupBy("method").agg(*[F.round(f(c), 6).alias(c) for c in ("auroc", "aupr", "map10")]).select(F.lit(mode).alias("mode"), "*") for mode, f in (("unfinished_is_zero", lambda c: F.avg(F.coalesce(c, F.lit(0.0)))), ("finished", F.avg))]
    return parts[0].unionByName(parts[1])


@query()
def wins(spark, d):
    """How often each method leads a library and measure, and how much its scores spread."""
    w = materialize(w_benchmark(spark, d)).unpivot(["method", "lib"], ["auroc", "aupr", "map10"], "measure", "value").where("value is not null")
    top = w.groupBy("lib", "measure").agg(F.max("value").alias("best"))
    return w.join(top, ["lib", "measure"]).groupBy("method").agg(F.count_if(F.col("value") == F.col("best")).alias("wins"), F.round(F.stddev("value"), 6).alias("spread"))


STEPS_SQL = f"""WITH {P.DB}, {P.TB}, o AS (SELECT doc_id AS fn_id, ntile(10) OVER (ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id) AS step FROM documents),
    p AS (SELECT t.fn_id AS ft, t.block_id AS bt, s.fn_id AS fs, step FROM tb t JOIN db s ON t.form = s.form JOIN o ON o.fn_id = s.fn_id WHERE s.form <> '')
    SELECT CAST(g AS INTEGER) AS step, (SELECT count(*) FROM o WHERE o.step <= g) AS functions, count(*) AS pairs, count(DISTINCT (ft, fs)) AS answers FROM p JOIN range(1, 11) r(g) ON p.step <= g GROUP BY g"""


@query(STEPS_SQL)
def w_scalability_work(spark, d):
    """Pairs and answers of the fixed queries as the repository grows in ten random-order steps."""
    from pyspark.sql import Window

    docs = read(spark, d, "documents").select(F.col("doc_id").alias("fs"))
    # the place of each document in the order: its place within a cell of the order, after the counts of the cells before
    h = docs.withColumn("h", F.md5(F.col("fs").cast("string"))).withColumn("cell", F.substring("h", 1, 3))
    cells = h.groupBy("cell").agg(F.count("*").alias("m"))  # 4096 at most
    sums = cells.select("cell", (F.sum("m").over(Window.orderBy("cell")) - F.col("m")).alias("before"), F.sum("m").over(Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("n"))
    placed = h.withColumn("i", F.row_number().over(Window.partitionBy("cell").orderBy("h", "fs"))).join(F.broadcast(sums), "cell").withColumn("i", F.col("i") + F.col("before"))
    size, more = F.floor(F.col("n") / 10), F.col("n") % 10  # the first tiles hold one more
    wide = more * (size + 1)
    step = F.when(F.col("i") <= wide, F.ceil(F.col("i") / (size + 1))).otherwise(more + F.ceil((F.col("i") - wide) / F.greatest(size, F.lit(1))))
    o = materialize(placed.select("fs", step.cast("int").alias("step")))
    p = materialize(P.form_pairs(spark, d).join(o, "fs").groupBy("ft", "fs", "step").agg(F.count("*").alias("m")))
    grown = lambda df, *a: df.withColumn("g", F.explode(F.sequence(F.col("step"), F.lit(10)))).groupBy(F.col("g").alias("step")).agg(*a)
    return grown(o, F.count("*").alias("functions")).join(grown(p, F.sum("m").alias("pairs"), F.count("*").alias("answers")), "step").select("step", "functions", "pairs", "answers")


@query(f"SELECT ft, count(*) AS answers, max(sim) AS best FROM ({SQL['clone_search']}) GROUP BY ft")
def w_binary_query(spark, d):
    """Every item at once: one job for a whole set of functions."""
    return clone_search(spark, d).groupBy("ft").agg(F.count("*").alias("answers"), F.max("sim").alias("best"))


@query(f"""SELECT p.ft, p.fs, sim, rnk FROM (SELECT item_id AS ft, doc_id AS fs FROM benchmark b JOIN documents d ON contains(d.text, b.text) WHERE length(b.text) > 0) p LEFT JOIN ({SQL['clone_search']}) c ON c.ft = p.ft AND c.fs = p.fs""")
def w_planted(spark, d):
    """Rank of each document that holds an item verbatim."""
    return truth.planted(read(spark, d, "benchmark"), read(spark, d, "documents")).select("ft", "fs").join(clone_search(spark, d), ["ft", "fs"], "left").select("ft", "fs", "sim", "rnk")


@query(f"WITH {FOREST} SELECT tree, CAST(level AS INTEGER) AS level, count(*) AS n FROM post GROUP BY 1, 2")
def w_incremental(spark, d):
    """Postings by level after five random-order batches; the SQL builds in one go."""
    pts = materialize(points(spark, d))
    part = lambda i: pts.where(F.pmod(F.xxhash64("id"), F.lit(5)) == i)
    counts = materialize(forest.counts(part(0), P.LEVELS))
    post, have = materialize(forest.leaves(part(0), counts, P.LEVELS, P.CAP)), part(0)
    for i in range(1, 5):
        c, p = forest.insert(counts, post, have, part(i), P.LEVELS, P.CAP)
        counts, post, have = materialize(c), materialize(p), have.unionByName(part(i))
    return post.groupBy("tree", "level").agg(F.count("*").alias("n"))


VLEVELS = build(500, k_root=2, k0_max=16)


@query()
def w_vectors(spark, d):
    """Neighbour search on dense vectors: recall of the forest for several bucket sizes."""
    s = sigs(spark, d).select(F.lit(0).alias("tree"), "id", "sig")
    s = materialize(s)
    truth_ = materialize(vector_knn(spark, d, 10))
    out = None
    for cap in (4, 16, 64):
        nodes, post = forest.build(s, VLEVELS, cap)
        loc = forest.locate(s.where("id % 20 = 0"), nodes, VLEVELS)
        cand = forest.candidates(loc, post).where("q <> id").select(F.col("q").alias("a"), F.col("id").alias("b"))
        one = metrics.recall_at(cand, truth_).agg(F.round(F.avg("recall"), 6).alias("recall")).select(F.lit(cap).alias("bucket_cap"), "recall")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {SIGS}, " + EXACT.removeprefix("WITH ") + ", k AS MATERIALIZED (SELECT vec_id, t, substr(sig, CAST(t * 4 + 1 AS BIGINT), 4) AS key FROM s, range(4) r(t)), h AS (SELECT l, a, b FROM knn, (VALUES (1), (2), (4)) v(l) WHERE rnk <= 10 AND EXISTS (SELECT 1 FROM k x JOIN k y ON x.t = y.t AND x.key = y.key WHERE x.vec_id = a AND y.vec_id = b AND x.t < l)) SELECT l, round(count(h.b) / count(*), 6) AS recall FROM (SELECT a, b FROM knn WHERE rnk <= 10) n CROSS JOIN (VALUES (1), (2), (4)) v(l) LEFT JOIN h USING (l, a, b) GROUP BY l")
def w_trees_sweep(spark, d):
    """Recall of the ten exact neighbours with one, two and four tables of four bits."""
    keyed = materialize(fixed_lsh.banded(sigs(spark, d), 4, 4))
    exact10 = materialize(vector_knn(spark, d, 10).select("a", "b"))
    x = keyed.select(F.col("id").alias("a"), "t", F.col("key").alias("x"))
    y = keyed.select(F.col("id").alias("b"), "t", F.col("key").alias("y"))
    first = exact10.join(x, "a").join(y, ["b", "t"]).groupBy("a", "b").agg(F.min(F.when(F.col("x") == F.col("y"), F.col("t"))).alias("t"))
    return first.withColumn("l", F.explode(F.array(F.lit(1), F.lit(2), F.lit(4)))).groupBy("l").agg(F.round(F.avg(F.when(F.col("t") < F.col("l"), 1).otherwise(0)), 6).alias("recall"))


RANKED = f"WITH {P.GRAPH}, {P.SIZE}, {P.SIMS}"


@query(f"{RANKED} SELECT toxic, quality, count(*) AS n, round(avg(sim), 6) AS mean_sim FROM sims JOIN labels ON doc_id = fs GROUP BY 1, 2")
def w_labels_report(spark, d):
    from .core import sims

    return sims(spark, d).join(read(spark, d, "labels"), F.col("doc_id") == F.col("fs")).groupBy("toxic", "quality").agg(F.count("*").alias("n"), F.round(F.avg("sim"), 6).alias("mean_sim"))


@query("""SELECT r_name, n_name, count(*) AS n_lines, count(DISTINCT l_orderkey) AS n_orders, count(DISTINCT p_brand) AS n_brands FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey
    JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey JOIN part ON p_partkey = l_partkey GROUP BY CUBE (r_name, n_name)""")
def w_star_report(spark, d):
    """Blocks and functions of the order graphs by geography."""
    j = read(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(read(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    j = j.join(read(spark, d, "customer").select("c_custkey", "c_nationkey"), F.col("c_custkey") == F.col("o_custkey")).join(read(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey"), F.col("n_nationkey") == F.col("c_nationkey"))
    j = j.join(read(spark, d, "region").select("r_regionkey", "r_name"), F.col("r_regionkey") == F.col("n_regionkey")).join(read(spark, d, "part").select("p_partkey", "p_brand"), F.col("p_partkey") == F.col("l_partkey"))
    return j.cube("r_name", "n_name").agg(F.count("*").alias("n_lines"), F.countDistinct("l_orderkey").alias("n_orders"), F.countDistinct("p_brand").alias("n_brands"))


# --- ablations ---


@query(f"WITH {P.GRAPH}, n AS (SELECT fn_id, count(*) AS n FROM tb GROUP BY 1), sims AS (SELECT ft, fs, round(count(DISTINCT bt) / max(n), 6) AS sim FROM pairs JOIN n ON n.fn_id = ft GROUP BY 1, 2) SELECT ft, fs, sim, row_number() OVER (PARTITION BY ft ORDER BY sim DESC, fs) AS rnk FROM sims")
def ablation_blocks_only(spark, d):
    """No graph: the share of the target's blocks that match."""
    n = P.item_blocks(spark, d).groupBy(F.col("fn_id").alias("ft")).agg(F.count("*").alias("n"))
    s = P.form_pairs(spark, d).groupBy("ft", "fs").agg(F.countDistinct("bt").alias("m")).join(n, "ft").select("ft", "fs", F.round(F.col("m") / F.col("n"), 6).alias("sim"))
    return ranking.top(s, None)


def _unnormalised(level):
    @query(None, f"ablation_level_{level}")
    def run(spark, d):
        """The method with equal normal forms at one level, by libraries."""
        a, u = M.aligned(spark, d, M.self_search(spark, d, level))
        c = metrics.curve(a, u)
        return metrics.auroc(c).join(metrics.aupr(c), "lib").join(metrics.map_at(a), "lib", "left")


for _level in T.LEVELS:
    _unnormalised(_level)


GROWTH = [(c, cap, build(1000, c=c, k_root=4, k0_max=32)) for c in (1.5, 2.0, 3.0) for cap in (2, 4, 16)]


@query(f"""WITH {P.DB}, {P.REPS}, rb AS (SELECT block_id, raw FROM db JOIN reps USING (block_id)), f AS MATERIALIZED ({P.features_sql('rb')}), pts AS MATERIALIZED (SELECT block_id AS id, sig FROM ({P.bits_sql('f')})),
    lv(c, cap, level, k) AS (VALUES {', '.join(f'({c}, {cap}, {x.level}, {x.k})' for c, cap, levels in GROWTH for x in levels)}), px AS MATERIALIZED (SELECT c, cap, id, level, substr(sig, 1, k) AS prefix FROM pts, lv),
    cn AS (SELECT c, cap, level, prefix, count(*) AS cnt FROM px GROUP BY ALL), post AS (SELECT c, cap, id, level, prefix FROM (SELECT px.*, row_number() OVER (PARTITION BY c, cap, id ORDER BY level DESC) AS n FROM px JOIN cn USING (c, cap, level, prefix) WHERE cnt <= cap OR level = 0) WHERE n = 1),
    leaf AS (SELECT c, cap, level, prefix, count(*) AS m FROM post GROUP BY ALL)
    SELECT CAST(c AS DOUBLE) AS c, CAST(cap AS INTEGER) AS bucket_cap, CAST((SELECT count(*) FROM lv l WHERE l.c = leaf.c AND l.cap = leaf.cap) AS INTEGER) AS levels, count(*) AS leaves, max(m) AS largest, round(avg(m), 6) AS mean FROM leaf GROUP BY c, cap""")
def ablation_growth(spark, d):
    """Leaves and their sizes for several growth constants and bucket sizes."""
    pts = materialize(points(spark, d).where("tree = 0"))
    out = None
    for c, cap, levels in GROWTH:
        post = forest.build(pts, levels, cap)[1]
        one = post.groupBy("level", "prefix").agg(F.count("*").alias("m")).agg(F.count("*").alias("leaves"), F.max("m").alias("largest"), F.round(F.avg("m"), 6).alias("mean")).select(F.lit(c).alias("c"), F.lit(cap).alias("bucket_cap"), F.lit(len(levels)).alias("levels"), "*")
        out = one if out is None else out.unionByName(one)
    return out


# --- the full method over its own index ---


def lengths_sql(n: str, bits: int) -> str:
    """Levels (level, k) of a forest over n points, as the schedule derives them."""
    return f"""lk AS (SELECT greatest(1, round(ln(1 / sqrt(n)) / ln(1 - 1 / 3.0))) AS k, 1 AS step FROM (SELECT greatest(2, count(*)) AS n FROM {n}) UNION ALL SELECT k * 2, step + 1 FROM lk WHERE k * 2 <= {bits}),
    lv AS MATERIALIZED (SELECT (SELECT max(step) FROM lk) - step AS level, CAST(k AS BIGINT) AS k FROM lk)"""


def nearest_sql(trees: int, bits: int, want: int, queries: str) -> str:
    """Candidates (tree, q, id) of the queries' features, widening from the leaf, over representatives."""
    return f"""rb AS (SELECT block_id, raw FROM db JOIN reps USING (block_id)), f AS MATERIALIZED ({P.features_sql('rb')}), {lengths_sql('reps', bits)},
    pts AS MATERIALIZED (SELECT CAST(tree AS INTEGER) AS tree, block_id AS id, sig FROM ({P.bits_sql('f', bits, trees)})), px AS MATERIALIZED (SELECT tree, id, level, substr(sig, 1, k) AS prefix FROM pts, lv),
    cn AS MATERIALIZED (SELECT tree, level, prefix, count(*) AS cnt FROM px GROUP BY ALL), qp AS MATERIALIZED (SELECT CAST(tree AS INTEGER) AS tree, block_id AS id, sig FROM ({P.bits_sql(queries, bits, trees)})),
    qx AS MATERIALIZED (SELECT tree, id, level, substr(sig, 1, k) AS prefix FROM qp, lv),
    stop AS MATERIALIZED (SELECT tree, id, level, prefix FROM (SELECT qx.*, row_number() OVER (PARTITION BY tree, id ORDER BY CASE WHEN cnt >= {want} THEN level ELSE 2 * (SELECT count(*) FROM lv) - level END) AS n FROM qx JOIN cn USING (tree, level, prefix)) WHERE n = 1),
    cand AS MATERIALIZED (SELECT stop.tree, stop.id AS q, px.id FROM stop JOIN px USING (tree, level, prefix))"""


def cosines_sql(queries: str, ids: str) -> str:
    return f"""na AS (SELECT block_id, sum(w * w) AS n2 FROM {queries} GROUP BY 1), nb AS (SELECT block_id, sum(w * w) AS n2 FROM f GROUP BY 1),
    cosines AS MATERIALIZED (SELECT a, b, round(sum(x.w * y.w) / sqrt(CAST(max(na.n2) AS DOUBLE) * max(nb.n2)), 6) AS cos FROM {ids} JOIN {queries} x ON x.block_id = a JOIN f y ON y.block_id = b AND y.feature = x.feature JOIN na ON na.block_id = a JOIN nb ON nb.block_id = b GROUP BY a, b)"""


FULL = f"""WITH RECURSIVE {P.DB}, {P.TB}, {P.DE}, {P.TE}, {P.REPS}, tf AS MATERIALIZED ({P.features_sql('tb')}), {nearest_sql(2, 128, 4, 'tf')}, ids AS (SELECT DISTINCT q AS a, id AS b FROM cand), {cosines_sql('tf', 'ids')},
    an AS MATERIALIZED (SELECT *, {NORM} AS norm FROM tb), bn AS MATERIALIZED (SELECT *, {NORM} AS norm FROM db),
    pairs AS MATERIALIZED (SELECT t.fn_id AS ft, t.block_id AS bt, s.fn_id AS fs, s.block_id AS bs FROM tb t JOIN db s ON trim(t.raw, ' ') = trim(s.raw, ' ')
        UNION SELECT a.fn_id, a.block_id, b.fn_id, b.block_id FROM an a JOIN bn b USING (norm) WHERE norm <> ''
        UNION SELECT a.fn_id, a.block_id, b.fn_id, b.block_id FROM cosines JOIN an a ON a.block_id = cosines.a JOIN reps ON reps.block_id = cosines.b JOIN bn b ON b.norm = reps.norm WHERE cos >= {P.TAU}),
    {P.LINKS}, {P.BOTH}, {P.REACH}, {P.PIECES}, {P.SIZE}, {P.SIMS}, g AS (SELECT ft, fs, count(DISTINCT (top_bt, top_bs)) AS n_subgraphs FROM pieces GROUP BY 1, 2),
    ranked AS (SELECT ft, fs, sim, n_nodes, n_edges, n_subgraphs, row_number() OVER (PARTITION BY ft ORDER BY sim DESC, fs) AS rnk FROM sims JOIN g USING (ft, fs))"""


def full_search(spark: SparkSession, d: str, how: search.Settings) -> DataFrame:
    return search.run(P.item_blocks(spark, d), P.doc_blocks(spark, d), how, lambda functions: P.blocks_of(spark, d, functions))


@query(f"{FULL} SELECT * FROM ranked WHERE rnk <= 10")
def search_type3(spark, d):
    """The whole method: near blocks found by the forest, whose levels follow from its size, join blocks with equal forms in the pieces."""
    return full_search(spark, d, search.Settings(tau=P.TAU, top=10))


@query(f"{FULL} SELECT ft, count(*) AS answers, max(sim) AS best, CAST(sum(n_subgraphs) AS BIGINT) AS pieces FROM ranked GROUP BY ft")
def w_binary_forest(spark, d):
    """Every item at once over the forest: one job for a whole set of functions."""
    return full_search(spark, d, search.Settings(tau=P.TAU)).groupBy("ft").agg(F.count("*").alias("answers"), F.max("sim").alias("best"), F.sum("n_subgraphs").alias("pieces"))


# --- near clones: query blocks with one token left out, which no equality finds ---

EDITS, EDIT_TREES, EDIT_BITS = 4, (1, 2, 4), 48
EDITED = f"""eb AS MATERIALIZED (SELECT block_id, CAST(block_id * 10 + v AS BIGINT) AS edit_id, list_concat(k[:p - 1], k[p + 1:]) AS k FROM (SELECT block_id, v, k, CAST(ceil(len(k) * v / {EDITS + 1}.0) AS BIGINT) AS p FROM (SELECT block_id, {P.norm_sql('raw', 'specific')} AS k FROM tb), range(1, {EDITS + 1}) r(v)) WHERE len(k) > {EDITS + 1}),
    ef AS MATERIALIZED (SELECT block_id, feature, count(*) AS w FROM (SELECT edit_id AS block_id, 'm:' || unnest(k) AS feature FROM eb UNION ALL SELECT edit_id, 'o:' || k[1] || '|' || unnest(k[2:]) FROM eb UNION ALL SELECT edit_id, 'g:' || unnest(list_transform(range(1, len(k)), lambda i: k[i] || ' ' || k[i + 1])) FROM eb) GROUP BY ALL)"""


def edited(spark: SparkSession, d: str) -> DataFrame:
    """Query blocks (block_id, tokens): every benchmark block of enough tokens, one token left out at each of several places."""
    size = F.size("tokens")
    b = P.normed(P.item_blocks(spark, d)).where(size > EDITS + 1).withColumn("v", F.explode(F.sequence(F.lit(1), F.lit(EDITS))))
    p = F.ceil(size * F.col("v") / (EDITS + 1)).cast("int")
    left = F.concat(F.slice("tokens", F.lit(1), p - 1), F.slice("tokens", p + 1, F.greatest(size - p, F.lit(0))))
    return b.select("fn_id", (F.col("block_id") * 10 + F.col("v")).cast("long").alias("block_id"), left.alias("tokens"))


NEAR_EXACT = f"{P.DB}, {P.TB}, {P.REPS}, {EDITED}, rb0 AS (SELECT block_id, raw FROM db JOIN reps USING (block_id))"


@query(f"WITH {NEAR_EXACT}, f AS MATERIALIZED ({P.features_sql('rb0')}), met AS (SELECT x.block_id AS a, y.block_id AS b, sum(x.w * y.w) AS dot FROM ef x JOIN f y USING (feature) GROUP BY 1, 2), na AS (SELECT block_id, sum(w * w) AS n2 FROM ef GROUP BY 1), nb AS (SELECT block_id, sum(w * w) AS n2 FROM f GROUP BY 1) SELECT a, b, cos FROM (SELECT a, b, round(dot / sqrt(CAST(na.n2 AS DOUBLE) * nb.n2), 6) AS cos FROM met JOIN na ON na.block_id = a JOIN nb ON nb.block_id = b) WHERE cos >= {P.TAU}")
def near_exact(spark, d):
    """All representatives within the threshold of an edited block: the exact route, by a join on prefixes of rare features."""
    reps = materialize(P.reps(spark, d).select("block_id", "norm")).withColumn("tokens", clones.words("norm"))
    return search.near(edited(spark, d), reps, search.Settings(tau=P.TAU, near="exact"))


RECALL = f"""WITH RECURSIVE {NEAR_EXACT}, {nearest_sql(max(EDIT_TREES), EDIT_BITS, 8, 'ef')}, met AS (SELECT x.block_id AS a, y.block_id AS b FROM ef x JOIN f y USING (feature) GROUP BY 1, 2), {cosines_sql('ef', 'met')},
    true_pairs AS (SELECT a, b, cos FROM cosines WHERE cos >= {P.TAU}), seen AS (SELECT q AS a, id AS b, min(tree) AS tree FROM cand GROUP BY 1, 2), t(trees) AS (VALUES {", ".join(f"({t})" for t in EDIT_TREES)}),
    best AS (SELECT a, max(cos) AS best FROM true_pairs GROUP BY 1), had AS (SELECT trees, p.a, max(CASE WHEN tree < trees THEN cos END) AS got FROM true_pairs p CROSS JOIN t LEFT JOIN seen s ON s.a = p.a AND s.b = p.b GROUP BY 1, 2)"""


@query(f"""{RECALL} SELECT CAST(trees AS INTEGER) AS trees, count(*) AS n_true, count(CASE WHEN tree < trees THEN 1 END) AS n_found, round(count(CASE WHEN tree < trees THEN 1 END) / count(*), 6) AS recall,
    (SELECT round(avg(CASE WHEN got IS NOT NULL THEN 1 ELSE 0 END), 6) FROM had h WHERE h.trees = t.trees) AS answered, (SELECT round(avg(acos(least(1, got)) / acos(least(1, best))), 4) FROM had h JOIN best USING (a) WHERE h.trees = t.trees AND best < 1) AS ratio
    FROM true_pairs p CROSS JOIN t LEFT JOIN seen s ON s.a = p.a AND s.b = p.b GROUP BY t.trees""")
def w_near_recall(spark, d):
    """The forest against the exact route on edited blocks, by number of trees: share of true pairs found, of queries that get
    a true pair, and how much farther the best one found is than the best there is."""
    e, reps = materialize(edited(spark, d)), materialize(P.reps(spark, d))
    how = search.Settings(tau=P.TAU, near="exact")
    true_pairs = materialize(search.near(e, reps, how).select("a", "b", "cos"))
    levels = build(max(2, reps.count()), k0_max=EDIT_BITS)
    pts = search.signed(reps, max(EDIT_TREES), EDIT_BITS)
    cand = forest.nearest(search.signed(e, max(EDIT_TREES), EDIT_BITS), forest.counts(pts, levels), pts, levels, 8)
    seen = cand.groupBy(F.col("q").alias("a"), F.col("id").alias("b")).agg(F.min("tree").alias("tree"))
    trees = F.explode(F.array(*[F.lit(t) for t in EDIT_TREES]))
    each = true_pairs.join(seen, ["a", "b"], "left").withColumn("trees", trees).withColumn("hit", F.coalesce(F.col("tree") < F.col("trees"), F.lit(False)))
    each = materialize(each)
    pairs = each.groupBy("trees").agg(F.count("*").alias("n_true"), F.count_if("hit").alias("n_found"))
    of = each.groupBy("trees", "a").agg(F.max(F.when(F.col("hit"), F.col("cos"))).alias("got"), F.max("cos").alias("best"))
    far = F.acos(F.least(F.lit(1.0), F.col("got"))) / F.when(F.col("best") < 1, F.acos(F.least(F.lit(1.0), F.col("best"))))
    of = of.groupBy("trees").agg(F.round(F.avg(F.when(F.col("got").isNotNull(), 1).otherwise(0)), 6).alias("answered"), F.round(F.avg(far), 4).alias("ratio"))
    return pairs.join(of, "trees").select("trees", "n_true", "n_found", F.round(F.col("n_found") / F.col("n_true"), 6).alias("recall"), "answered", "ratio")
