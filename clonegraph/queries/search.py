"""Block search: forest, exact neighbours, fixed hashing, other families; clone types."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import families as FAM
from ..functions import text as T
from ..operators import clones, exact, fixed_lsh, forest, graphs, isomorphism
from ..operators.joins import small_side
from ..plans.choose import BROADCAST_ROWS
from ..plans.storage import load_index, materialize, save_index, shared_dir
from ..sources.tables import read
from . import parts as P
from . import query
from .core import DENSE, PLANES

LV = ", ".join(f"({x.level}, {x.k})" for x in P.LEVELS)
FOREST = f"""{P.DB}, {P.TB}, {P.REPS}, rb AS (SELECT block_id, raw FROM db JOIN reps USING (block_id)),
    f AS MATERIALIZED ({P.features_sql('rb')}), pts AS MATERIALIZED (SELECT CAST(tree AS INTEGER) AS tree, block_id AS id, sig FROM ({P.bits_sql('f', trees=P.TREES)})),
    lv(level, k) AS (VALUES {LV}), px AS MATERIALIZED (SELECT tree, id, level, substr(sig, 1, k) AS prefix FROM pts, lv),
    cn AS MATERIALIZED (SELECT tree, level, prefix, count(*) AS cnt FROM px GROUP BY ALL),
    post AS MATERIALIZED (SELECT tree, level, prefix, id FROM (SELECT px.*, row_number() OVER (PARTITION BY tree, id ORDER BY level DESC) AS n FROM px JOIN cn USING (tree, level, prefix) WHERE cnt <= {P.CAP} OR level = 0) WHERE n = 1),
    nodes AS MATERIALIZED (SELECT tree, level, prefix, cnt, false AS leaf FROM cn WHERE cnt > {P.CAP} AND level > 0 UNION ALL SELECT tree, level, prefix, count(*), true FROM post GROUP BY ALL)"""
QUERY = f"""tf AS MATERIALIZED ({P.features_sql('tb')}), qp AS MATERIALIZED (SELECT CAST(tree AS INTEGER) AS tree, block_id AS id, sig FROM ({P.bits_sql('tf', trees=P.TREES)})),
    qx AS MATERIALIZED (SELECT tree, id, level, substr(sig, 1, k) AS prefix FROM qp, lv),
    loc AS MATERIALIZED (SELECT tree, id, level, prefix, leaf FROM (SELECT qx.*, leaf, row_number() OVER (PARTITION BY tree, id ORDER BY level) AS n FROM qx JOIN nodes USING (tree, level, prefix)) WHERE n = 1)"""
FQ = f"WITH {FOREST}, {QUERY}"
LEAFS = "SELECT DISTINCT loc.id AS q, post.id FROM loc JOIN post USING (tree, level, prefix) WHERE leaf"


def points(spark: SparkSession, d: str) -> DataFrame:
    return P.points(P.reps(spark, d))


def built(spark: SparkSession, d: str):
    pts = materialize(points(spark, d))
    node_table, post = forest.build(pts, P.LEVELS, P.CAP)
    return pts, node_table, post


def targets(spark: SparkSession, d: str) -> DataFrame:
    return P.normed(P.item_blocks(spark, d))


def located(spark: SparkSession, d: str, how: str = "empty"):
    pts, node_table, post = built(spark, d)
    return forest.locate(P.points(targets(spark, d)), node_table, P.LEVELS, how), pts, post


@query(f"WITH {P.TB}, f AS MATERIALIZED ({P.features_sql('tb')}), lv(level, k) AS (VALUES {LV}) SELECT block_id AS id, CAST(level AS INTEGER) AS level, substr(sig, 1, k) AS prefix FROM ({P.bits_sql('f')}), lv")
def level_prefixes(spark, d):
    return forest.prefixes(P.points(targets(spark, d), 1), P.LEVELS).select("id", "level", "prefix")


@query(f"WITH {FOREST} SELECT tree, CAST(level AS INTEGER) AS level, prefix, cnt, leaf FROM nodes")
def forest_nodes(spark, d):
    return built(spark, d)[1]


@query(f"WITH {FOREST} SELECT tree, CAST(level AS INTEGER) AS level, prefix, id FROM post")
def forest_leaves(spark, d):
    return built(spark, d)[2]


@query(f"WITH {FOREST} SELECT tree, CAST(level AS INTEGER) AS level, leaf, count(*) AS n_nodes, CAST(max(cnt) AS BIGINT) AS largest FROM nodes GROUP BY ALL")
def forest_occupancy(spark, d):
    return built(spark, d)[1].groupBy("tree", "level", "leaf").agg(F.count("*").alias("n_nodes"), F.max("cnt").alias("largest"))


@query(f"{FQ} SELECT tree, id, CAST(level AS INTEGER) AS level, prefix, leaf FROM loc WHERE leaf")
def query_leaf(spark, d):
    return located(spark, d)[0]


@query(f"{FQ} SELECT tree, id, CAST(level AS INTEGER) AS level, prefix, leaf FROM loc")
def query_leaf_ascend(spark, d):
    return located(spark, d, "ascend")[0]


@query(f"{FQ}, c AS ({LEAFS}) SELECT q, id FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY id) AS n FROM c) WHERE n <= {2 * P.TREES}")
def alsh_candidates(spark, d):
    loc, _, post = located(spark, d)
    return forest.candidates(loc, post, 2 * P.TREES)


@query(f"{FQ} {LEAFS}")
def alsh_candidates_full(spark, d):
    loc, _, post = located(spark, d)
    return forest.candidates(loc, post)


def near(spark: SparkSession, d: str) -> DataFrame:
    """Candidates of every benchmark block with their cosines: (a, b, cos)."""
    loc, pts, _ = located(spark, d, "ascend")
    cand = materialize(forest.candidates(loc, forest.prefixes(pts, P.LEVELS)).select(F.col("q").alias("a"), F.col("id").alias("b")))
    return clones.cosines(cand, clones.weights(targets(spark, d)), clones.weights(formed(spark, d, cand.select(F.col("b").alias("block_id")))))


def formed(spark: SparkSession, d: str, ids: DataFrame) -> DataFrame:
    """Document blocks of some ids with their normal forms; no other block is normalised."""
    return P.normed(P.doc_blocks(spark, d).join(ids.distinct(), "block_id", "left_semi"))


NEAR = f"""{FQ}, ids AS MATERIALIZED (SELECT DISTINCT loc.id AS a, px.id AS b FROM loc JOIN px USING (tree, level, prefix)),
    na AS (SELECT block_id, sum(w * w) AS n2 FROM tf GROUP BY 1), nb AS (SELECT block_id, sum(w * w) AS n2 FROM f GROUP BY 1),
    dots AS (SELECT a, b, sum(x.w * y.w) AS dot FROM ids JOIN tf x ON x.block_id = a JOIN f y ON y.block_id = b AND y.feature = x.feature GROUP BY 1, 2),
    cosines AS (SELECT ids.a, ids.b, round(coalesce(dot / sqrt(CAST(na.n2 AS DOUBLE) * nb.n2), 0), 6) AS cos FROM ids LEFT JOIN dots USING (a, b) LEFT JOIN na ON na.block_id = ids.a LEFT JOIN nb ON nb.block_id = ids.b)"""


@query(f"{NEAR} SELECT a, b, cos, rnk FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY cos DESC, b) AS rnk FROM cosines) WHERE rnk <= 5")
def alsh_knn(spark, d):
    c = near(spark, d).withColumn("cos", F.round("cos", 6))
    return exact.best(c, "a", "b", "cos", 5)


@query(f"{NEAR} SELECT a, count(*) AS n, max(cos) AS best FROM cosines WHERE cos >= {P.TAU} GROUP BY a")
def ball_cover(spark, d):
    """What the forest returns within the ball of the threshold's angle."""
    c = near(spark, d).withColumn("cos", F.round("cos", 6)).where(F.col("cos") >= P.TAU)
    return c.groupBy("a").agg(F.count("*").alias("n"), F.max("cos").alias("best"))


@query(f"WITH {P.DB}, {P.TB} SELECT t.fn_id AS ft, t.block_id AS bt, s.fn_id AS fs, s.block_id AS bs FROM tb t JOIN db s ON trim(t.raw, ' ') = trim(s.raw, ' ')")
def pairs_type1(spark, d):
    return clones.equal_pairs(P.item_blocks(spark, d), P.doc_blocks(spark, d), F.trim("raw"))


NORM = f"array_to_string({P.norm_sql('raw', 'specific')}, ' ')"


@query(f"WITH {P.DB}, {P.TB}, a AS (SELECT *, {NORM} AS norm FROM tb), b AS (SELECT *, {NORM} AS norm FROM db) SELECT a.fn_id AS ft, a.block_id AS bt, b.fn_id AS fs, b.block_id AS bs FROM a JOIN b USING (norm) WHERE norm <> ''")
def pairs_type2(spark, d):
    return clones.equal_pairs(targets(spark, d), P.normed(P.doc_blocks(spark, d)), "norm")


def near_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Type III pairs: representatives within the threshold, then their members."""
    close = materialize(near(spark, d).where(F.round("cos", 6) >= P.TAU).select(F.col("a").alias("bt"), F.col("b").alias("rep_id")))
    forms = materialize(formed(spark, d, close.select(F.col("rep_id").alias("block_id"))).select(F.col("block_id").alias("rep_id"), "norm"))
    members = small_side(P.normed(P.doc_blocks(spark, d)).select("fn_id", "block_id", "norm"), close.join(forms, "rep_id"), ["norm"], BROADCAST_ROWS)
    return members.select((F.col("bt") / graphs.ID_BASE).cast("long").alias("ft"), "bt", F.col("fn_id").alias("fs"), F.col("block_id").alias("bs"))


THREE = f"""{NEAR}, mem AS (SELECT fn_id, db.block_id, reps.block_id AS rep_id FROM (SELECT *, {NORM} AS norm FROM db) db JOIN reps USING (norm)),
    p3 AS (SELECT bt // 1000000 AS ft, bt, fn_id AS fs, block_id AS bs FROM (SELECT a AS bt, b AS rep_id FROM cosines WHERE cos >= {P.TAU}) JOIN mem USING (rep_id))"""


@query(f"{THREE} SELECT * FROM p3")
def pairs_type3(spark, d):
    return near_pairs(spark, d)


@query(f"""{THREE}, p1 AS (SELECT t.fn_id AS ft, t.block_id AS bt, s.fn_id AS fs, s.block_id AS bs FROM tb t JOIN db s ON trim(t.raw, ' ') = trim(s.raw, ' ')),
    p2 AS (SELECT a.fn_id AS ft, a.block_id AS bt, b.fn_id AS fs, b.block_id AS bs FROM (SELECT *, {NORM} AS norm FROM tb) a JOIN (SELECT *, {NORM} AS norm FROM db) b USING (norm) WHERE norm <> '')
    SELECT ft, bt, fs, bs, CAST(min(t) AS INTEGER) AS clone_type FROM (SELECT *, 1 AS t FROM p1 UNION ALL SELECT *, 2 FROM p2 UNION ALL SELECT *, 3 FROM p3) GROUP BY ft, bt, fs, bs""")
def pair_types(spark, d):
    return clones.typed(pairs_type1(spark, d), pairs_type2(spark, d), near_pairs(spark, d))


@query(f"WITH {FOREST} SELECT 'nodes' AS part, tree, CAST(level AS INTEGER) AS level, prefix, cnt AS v FROM nodes UNION ALL SELECT 'postings', tree, CAST(level AS INTEGER), prefix, id FROM post")
def index_roundtrip(spark, d):
    import uuid

    _, node_table, post = built(spark, d)
    path = f"{shared_dir(spark)}/index-{uuid.uuid4().hex}"
    save_index(node_table, post, path)
    n, p = load_index(spark, path)
    cols = ["tree", "level", "prefix", "v"]
    return n.withColumn("v", F.col("cnt")).select(F.lit("nodes").alias("part"), *cols).unionByName(p.withColumn("v", F.col("id")).select(F.lit("postings").alias("part"), *cols))


@query(f"WITH {FOREST} SELECT tree, CAST(level AS INTEGER) AS level, prefix, id FROM post")
def incremental_equals_bulk(spark, d):
    """Three batches, inserted one after the other; the SQL is the bulk build."""
    pts = materialize(points(spark, d))
    batch = lambda i: pts.where(F.pmod("id", F.lit(3)) == i)
    counts = materialize(forest.counts(batch(0), P.LEVELS))
    post, have = materialize(forest.leaves(batch(0), counts, P.LEVELS, P.CAP)), batch(0)
    for i in (1, 2):
        c, p = forest.insert(counts, post, have, batch(i), P.LEVELS, P.CAP)
        counts, post, have = materialize(c), materialize(p), have.unionByName(batch(i))
    return post


EMB = "e AS MATERIALIZED (SELECT vec_id, label, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings)"
EXACT = f"WITH {EMB}, c AS (SELECT q.vec_id AS a, p.vec_id AS b, round(list_dot_product(q.v, p.v) / sqrt(list_dot_product(q.v, q.v) * list_dot_product(p.v, p.v)), 6) AS cos FROM e q JOIN e p ON p.vec_id <> q.vec_id WHERE q.vec_id % 20 = 0), knn AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY cos DESC, b) AS rnk FROM c) WHERE rnk <= 20)"


def vector_knn(spark: SparkSession, d: str, k: int = 20) -> DataFrame:
    e = read(spark, d, "embeddings")
    return exact.knn(e.where("vec_id % 20 = 0"), e, k)


@query(f"{EXACT} SELECT a, b, cos, rnk FROM knn WHERE rnk <= 10")
def exact_knn(spark, d):
    return vector_knn(spark, d, 10)


@query(f"WITH {P.DB}, {P.TB}, {P.REPS}, rb AS (SELECT block_id, raw FROM db JOIN reps USING (block_id)), f AS MATERIALIZED ({P.features_sql('rb')}), tf AS MATERIALIZED ({P.features_sql('tb')}), na AS (SELECT block_id, sum(w * w) AS n2 FROM tf GROUP BY 1), nb AS (SELECT block_id, sum(w * w) AS n2 FROM f GROUP BY 1), c AS (SELECT a, b, round(dot / sqrt(CAST(na.n2 AS DOUBLE) * nb.n2), 6) AS cos FROM (SELECT x.block_id AS a, y.block_id AS b, sum(x.w * y.w) AS dot FROM tf x JOIN f y USING (feature) GROUP BY 1, 2) JOIN na ON na.block_id = a JOIN nb ON nb.block_id = b) SELECT a, b, cos, rnk FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY cos DESC, b) AS rnk FROM c) WHERE rnk <= 3")
def exact_knn_text(spark, d):
    return exact.sparse_knn(clones.weights(targets(spark, d)), clones.weights(P.reps(spark, d)), 3)


def _hash(level):
    @query(f"WITH {P.DB}, n AS (SELECT fn_id, block_id, array_to_string({P.norm_sql('raw', level)}, ' ') AS norm FROM db) SELECT md5(norm) AS h, count(*) AS n_blocks, count(DISTINCT fn_id) AS n_functions FROM n WHERE norm <> '' GROUP BY norm HAVING count(*) > 1", f"hash_clones_{level}")
    def run(spark, d):
        return exact.hash_clones(clones.normal_form(P.doc_blocks(spark, d), level))


for _level in T.LEVELS:
    _hash(_level)

SIGS = f"s AS MATERIALIZED ({DENSE})"
PAIRS_OF = "SELECT DISTINCT x.vec_id AS a, y.vec_id AS b FROM k x JOIN k y ON x.t = y.t AND x.key = y.key AND x.vec_id < y.vec_id"


def sigs(spark: SparkSession, d: str) -> DataFrame:
    from ..functions import hyperplanes

    return read(spark, d, "embeddings").select(F.col("vec_id").alias("id"), hyperplanes.dense_signature(F.col("embedding"), PLANES).alias("sig"))


def tables_sql(l: int, k: int) -> str:
    return f"k AS MATERIALIZED (SELECT vec_id, t, substr(sig, CAST(t * {k} + 1 AS BIGINT), {k}) AS key FROM s, range({l}) r(t))"


@query(f"WITH {SIGS}, {tables_sql(2, 8)} {PAIRS_OF}")
def fixed_lsh_pairs(spark, d):
    return fixed_lsh.pairs(fixed_lsh.banded(sigs(spark, d), 2, 8))


@query(f"WITH {SIGS}, {tables_sql(4, 4)} SELECT count(*) AS n_pairs, CAST(sum(a) AS BIGINT) AS sum_a, CAST(sum(b) AS BIGINT) AS sum_b FROM ({PAIRS_OF})")
def banded_pairs(spark, d):
    return fixed_lsh.pairs(fixed_lsh.banded(sigs(spark, d), 4, 4)).agg(F.count("*").alias("n_pairs"), F.sum("a").alias("sum_a"), F.sum("b").alias("sum_b"))


@query(f"WITH {SIGS}, {tables_sql(1, 6)} SELECT x.vec_id AS q, count(*) AS n FROM k x JOIN k y ON x.key = y.key AND x.vec_id <> y.vec_id WHERE x.vec_id % 20 = 0 GROUP BY 1")
def single_radius(spark, d):
    keyed = fixed_lsh.banded(sigs(spark, d), 1, 6)
    return fixed_lsh.lookup(keyed.where("id % 20 = 0"), keyed).groupBy("q").agg(F.count("*").alias("n"))


@query(f"WITH {SIGS}, k AS MATERIALIZED (SELECT vec_id, t, substr(sig, 1, CAST(16 - t * 4 AS BIGINT)) AS key FROM s, range(4) r(t)), h AS (SELECT x.vec_id AS q, y.vec_id AS id, min(x.t) AS radius FROM k x JOIN k y ON x.t = y.t AND x.key = y.key AND x.vec_id <> y.vec_id WHERE x.vec_id % 20 = 0 GROUP BY 1, 2) SELECT q, id, CAST(radius AS INTEGER) AS radius FROM (SELECT *, min(radius) OVER (PARTITION BY q) AS m FROM h) WHERE radius = m")
def multi_radius(spark, d):
    """One index for each radius; a query takes the smallest radius with an answer."""
    return fixed_lsh.multi_radius(sigs(spark, d), "id % 20 = 0", [16, 12, 8, 4])


@query(f"WITH {SIGS}, k AS MATERIALIZED (SELECT vec_id, n, substr(sig, 1, CAST(n AS BIGINT)) AS p FROM s, range(1, 17) r(n)), h AS (SELECT x.vec_id AS q, x.n, count(*) AS c FROM k x JOIN k y ON x.n = y.n AND x.p = y.p AND x.vec_id <> y.vec_id WHERE x.vec_id % 20 = 0 GROUP BY 1, 2) SELECT q, CAST(max(n) AS INTEGER) AS depth, max_by(c, n) AS found FROM h WHERE c >= 5 GROUP BY q")
def bitwise_forest(spark, d):
    """Ascent bit by bit until five points are found."""
    return fixed_lsh.bitwise(sigs(spark, d), "id % 20 = 0", 16, 5)


@query(f"WITH {EMB}, p AS (SELECT vec_id, {', '.join(f'round(list_dot_product(v, {p}::DOUBLE[]), 9) AS p{i}' for i, p in enumerate(PLANES[:8]))} FROM e), m AS (SELECT {', '.join(f'median(p{i}) AS m{i}' for i in range(8))} FROM p) SELECT vec_id, {' || '.join(f'''CASE WHEN p{i} >= m{i} THEN '1' ELSE '0' END''' for i in range(8))} AS sig FROM p, m")
def median_bits(spark, d):
    """Data-dependent bits: thresholds are medians over the whole table, so any insertion changes them."""
    return fixed_lsh.median_bits(read(spark, d, "embeddings"), PLANES[:8])


@query(f"WITH {P.TB}, t AS (SELECT block_id, unnest({P.norm_sql('raw', 'specific')}) AS t FROM tb) SELECT block_id, {', '.join(f'''min(md5(t || ':{i}')) AS h{i}''' for i in range(4))} FROM t GROUP BY 1")
def minhash_sig(spark, d):
    return targets(spark, d).where(F.size("tokens") > 0).select("block_id", *[FAM.minhash(F.col("tokens"), i).alias(f"h{i}") for i in range(4)])


@query(f"WITH {SIGS} SELECT vec_id AS id, substr(sig, 2, 1) || substr(sig, 6, 1) || substr(sig, 11, 1) || substr(sig, 16, 1) AS key FROM s")
def hamming_bits(spark, d):
    return sigs(spark, d).select("id", FAM.hamming(F.col("sig"), [2, 6, 11, 16]).alias("key"))


@query(f"WITH {EMB} SELECT vec_id, {', '.join(f'CAST(floor(round(list_dot_product(v, {p}::DOUBLE[]) + 0.5, 9) / 0.25) AS BIGINT) AS k{i}' for i, p in enumerate(PLANES[:4]))} FROM e")
def pstable_keys(spark, d):
    return read(spark, d, "embeddings").select("vec_id", *[FAM.pstable(F.col("embedding"), p, 0.5, 0.25).alias(f"k{i}") for i, p in enumerate(PLANES[:4])])


@query(f"WITH {FOREST} SELECT tree, sig AS prefix, count(*) AS cnt FROM pts GROUP BY 1, 2")
def degenerate_forest(spark, d):
    """With no room in a bucket every point falls to level 0: the fixed scheme of the full length."""
    post = forest.build(materialize(points(spark, d)), P.LEVELS, 0)[1]
    return post.groupBy("tree", "prefix").agg(F.count("*").alias("cnt"))


EDGES3 = "SELECT a.fn_id, a.src AS v1, a.dst AS v2, b.dst AS v3 FROM te a JOIN te b ON a.dst = b.src AND a.fn_id = b.fn_id WHERE a.src <> b.dst AND a.src <> a.dst AND b.src <> b.dst"


@query(f"WITH {P.GRAPH}, q AS ({EDGES3}), f AS (SELECT block_id, form FROM tb UNION ALL SELECT block_id, form FROM db) SELECT q.fn_id AS ft, a.fn_id AS fs, q.v1, q.v2, q.v3, a.src AS w1, a.dst AS w2, b.dst AS w3 FROM q JOIN tb x ON x.block_id = v1 JOIN tb y ON y.block_id = v2 JOIN tb z ON z.block_id = v3 JOIN db i ON i.form = x.form JOIN de a ON a.src = i.block_id JOIN db j ON j.block_id = a.dst AND j.form = y.form JOIN de b ON b.src = a.dst JOIN db k ON k.block_id = b.dst AND k.form = z.form WHERE a.src <> a.dst AND a.dst <> b.dst AND a.src <> b.dst")
def path3_embeddings(spark, d):
    """Label-preserving embeddings of every three-block path of a target."""
    t, r = P.item_blocks(spark, d), P.doc_blocks(spark, d)
    return isomorphism.path_embeddings(t, graphs.text_edges(t), r, graphs.text_edges(r))


@query()
def reduction_search(spark, d):
    """Every connected subgraph of up to five blocks of small targets, issued to the isomorphism search."""
    t, r = P.item_blocks(spark, d), P.doc_blocks(spark, d)
    return isomorphism.reduced_search(t, graphs.text_edges(t), r, graphs.text_edges(r))


@query()
def reduction_subgraphs(spark, d):
    """Connected subgraphs of each target of at most six blocks: what the reduction to isomorphism would have to issue."""
    t = P.item_blocks(spark, d)
    return isomorphism.all_subgraphs(t, graphs.text_edges(t), 6)

