"""Graphs, normal forms, features, subgraphs and the ranked search."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import hyperplanes, schedule
from ..functions import text as T
from ..operators import clones, graphs, ranking, subgraph
from ..sources.tables import read
from . import parts as P
from . import query


@query(f"WITH {P.DB} SELECT * FROM db")
def doc_blocks(spark, d):
    return P.doc_blocks(spark, d)


@query(f"WITH {P.DB}, {P.DE} SELECT * FROM de")
def doc_edges(spark, d):
    return graphs.text_edges(P.doc_blocks(spark, d))


ORDERED = """SELECT {fn} AS fn_id, CAST({fn} * 1000000 + row_number() OVER (PARTITION BY {fn} ORDER BY {order}) AS BIGINT) AS block_id, {again} AS again FROM {table}"""
STEPS = """SELECT DISTINCT fn_id, src, dst FROM (SELECT fn_id, block_id AS src, lead(block_id) OVER (PARTITION BY fn_id ORDER BY block_id) AS dst FROM b
    UNION ALL SELECT fn_id, block_id, lead(block_id) OVER (PARTITION BY fn_id, again ORDER BY block_id) FROM b) WHERE dst IS NOT NULL"""


@query(f"WITH b AS ({ORDERED.format(fn='conv_id', order='turn', again='role', table='conversations')}) {STEPS}")
def conv_graph(spark, d):
    return graphs.from_conversations(read(spark, d, "conversations"))[1]


@query(f"WITH b AS ({ORDERED.format(fn='l_orderkey', order=', '.join(graphs.LINE_ORDER), again='l_returnflag', table='lineitem')}) {STEPS}")
def order_graph(spark, d):
    return graphs.from_orders(read(spark, d, "lineitem"))[1]


SESSION = "(SELECT *, user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS session FROM events)"


@query(f"WITH b AS ({ORDERED.format(fn='session', order='ts, event_id', again='event_type', table=SESSION)}) {STEPS}")
def event_graph(spark, d):
    return graphs.from_events(read(spark, d, "events"))[1]


@query()
def page_graph(spark, d):
    return graphs.from_pages(read(spark, d, "pages"))[1]


@query(f"WITH {P.DB} SELECT block_id, array_to_string({P.tokens_sql('raw')}, ' ') AS tokens, CAST(len({P.tokens_sql('raw')}) AS BIGINT) AS n_tokens FROM db")
def block_tokens(spark, d):
    t = T.tokenize(F.col("raw"))
    return P.doc_blocks(spark, d).select("block_id", F.array_join(t, " ").alias("tokens"), F.size(t).cast("long").alias("n_tokens"))


def _norm(level):
    @query(f"WITH {P.DB} SELECT block_id, array_to_string({P.norm_sql('raw', level)}, ' ') AS norm FROM db", f"norm_{level}")
    def run(spark, d):
        return clones.normal_form(P.doc_blocks(spark, d), level).select("block_id", "norm")


for _level in T.LEVELS:
    _norm(_level)


def _family(name):
    @query(f"WITH {P.DB}, f AS ({P.features_sql('db', families=(name,))}) SELECT feature, CAST(sum(w) AS BIGINT) AS total, count(*) AS n_blocks FROM f GROUP BY feature", f"feat_{name}")
    def run(spark, d):
        return clones.weights(P.normed(P.doc_blocks(spark, d)), (name,)).groupBy("feature").agg(F.sum("w").alias("total"), F.count("*").alias("n_blocks"))


for _name in T.FAMILIES:
    _family(_name)


@query(f"WITH {P.TB}, f AS ({P.features_sql('tb')}) SELECT * FROM f")
def block_features(spark, d):
    return clones.weights(P.normed(P.item_blocks(spark, d)))


COS = """nn AS (SELECT block_id, sum(w * w) AS n2 FROM f GROUP BY 1),
    dots AS (SELECT a, b, sum(x.w * y.w) AS dot FROM ids JOIN f x ON x.block_id = a JOIN f y ON y.block_id = b AND y.feature = x.feature GROUP BY 1, 2),
    cosines AS (SELECT ids.a, ids.b, coalesce(dot / sqrt(CAST(p.n2 AS DOUBLE) * q.n2), 0) AS cos FROM ids LEFT JOIN dots USING (a, b) LEFT JOIN nn p ON p.block_id = ids.a LEFT JOIN nn q ON q.block_id = ids.b)"""


@query(f"WITH {P.TB}, {P.TE}, f AS MATERIALIZED ({P.features_sql('tb')}), ids AS (SELECT DISTINCT src AS a, dst AS b FROM te), {COS} SELECT a, b, round(cos, 6) AS cos, round(acos(least(1, greatest(-1, cos))), 5) AS theta FROM cosines")
def cosine_pairs(spark, d):
    b = P.item_blocks(spark, d)
    f = clones.weights(P.normed(b))
    got = clones.cosines(graphs.text_edges(b).select(F.col("src").alias("a"), F.col("dst").alias("b")).distinct(), f, f)
    return got.select("a", "b", F.round("cos", 6).alias("cos"), F.round(clones.angle(F.col("cos")), 5).alias("theta"))


@query(f"""WITH {P.TB}, n AS (SELECT block_id, {P.norm_sql('raw', 'specific')} AS k FROM tb WHERE len({P.tokens_sql('raw')}) > 0), one AS (SELECT block_id, feature, count(*) AS w FROM (SELECT block_id, unnest(k) AS feature FROM n) GROUP BY ALL),
    three AS (SELECT block_id, feature, count(*) AS w FROM (SELECT block_id, unnest(list_concat(k, list_concat(k, k))) AS feature FROM n) GROUP BY ALL)
    SELECT block_id, round(sum(x.w * y.w) / sqrt(CAST(sum(x.w * x.w) AS DOUBLE) * sum(y.w * y.w)), 6) AS cos FROM one x JOIN three y USING (block_id, feature) GROUP BY block_id""")
def unroll_invariance(spark, d):
    """A block against itself repeated three times: by mnemonics the angle is nothing."""
    b = P.normed(P.item_blocks(spark, d)).where(F.size("tokens") > 0)
    one = clones.weights(b, ("mnemonic",))
    three = clones.weights(b.withColumn("tokens", F.flatten(F.array("tokens", "tokens", "tokens"))), ("mnemonic",))
    ids = b.select(F.col("block_id").alias("a"), F.col("block_id").alias("b"))
    return clones.cosines(ids, one, three).select(F.col("a").alias("block_id"), F.round("cos", 6).alias("cos"))


@query(f"WITH {P.TB}, f AS MATERIALIZED ({P.features_sql('tb')}) SELECT block_id, sig FROM ({P.bits_sql('f')})")
def hyperplane_bits(spark, d):
    return P.points(P.normed(P.item_blocks(spark, d)), 1).select(F.col("id").alias("block_id"), "sig")


@query(f"WITH {P.TB}, f AS MATERIALIZED ({P.features_sql('tb')}) SELECT block_id, sig FROM ({P.bits_sql('f', 16)})")
def hyperplane_bits_native(spark, d):
    """The same without Python: weights in a map, signs by higher-order functions."""
    w = clones.weights(P.normed(P.item_blocks(spark, d))).groupBy("block_id").agg(F.map_from_entries(F.collect_list(F.struct("feature", "w"))).alias("m"))
    return w.select("block_id", hyperplanes.signature_native(F.col("m"), 16).alias("sig"))


PLANES = [[round(float(x), 6) for x in p] for p in hyperplanes.gaussian(64, 16)]
DENSE = " || ".join(f"(CASE WHEN round(list_dot_product(e, {p}::DOUBLE[]), 9) >= 0 THEN '1' ELSE '0' END)" for p in PLANES)
DENSE = f"SELECT vec_id, {DENSE} AS sig FROM (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings)"


@query(DENSE)
def dense_bits(spark, d):
    return read(spark, d, "embeddings").select("vec_id", hyperplanes.dense_signature(F.col("embedding"), PLANES).alias("sig"))


AXIS = "x AS (SELECT vec_id, acos(greatest(-1, least(1, CAST(embedding[1] AS DOUBLE)))) AS r FROM embeddings WHERE embedding[1] IS NOT NULL)"


def axis_angles(spark: SparkSession, d: str) -> DataFrame:
    """(vec_id, r): the angle of each unit vector to the first axis."""
    return read(spark, d, "embeddings").select("vec_id", F.get("embedding", F.lit(0)).cast("double").alias("x")).where("x is not null").select("vec_id", clones.angle(F.col("x")).alias("r"))


@query(f"WITH {AXIS} SELECT vec_id, round(r, 9) AS theta, round(acos(-cos(r)) / pi(), 9) AS p, round(1 - r / pi(), 9) AS p1, round(1 - least(1, 2 * r / pi()), 9) AS p2 FROM x")
def collision_law(spark, d):
    """The chance of a collision at every vector's angle to the first axis (p1), by the opposite angle too (p), and at twice the angle (p2)."""
    r = F.col("r")
    return axis_angles(spark, d).select("vec_id", F.round(r, 9).alias("theta"), F.round(clones.angle(-F.cos(r)) / math.pi, 9).alias("p"), F.round(hyperplanes.collision_probability(r), 9).alias("p1"), F.round(1 - F.least(F.lit(1.0), 2 * r / math.pi), 9).alias("p2"))


@query("""WITH RECURSIVE v AS (SELECT l_suppkey AS library, greatest(count(*), 2) AS n FROM lineitem GROUP BY 1), s AS (SELECT library, n, greatest(1, round(ln(1 / sqrt(n)) / ln(1 - 1 / 3.0))) AS k, 1 AS step FROM v
    UNION ALL SELECT library, n, k * 2, step + 1 FROM s WHERE k * 2 <= 128)
    SELECT library, CAST(n AS BIGINT) AS n, CAST(max(step) OVER (PARTITION BY library) - step AS BIGINT) AS level, CAST(k AS BIGINT) AS k, round(pi() * (1 - pow(1 / sqrt(n), 1 / k)), 9) AS r FROM s""")
def alsh_schedule(spark, d):
    """The levels of a forest over each supplier's line items, from how many there are."""

    @F.udf("array<struct<level:bigint,k:bigint,r:double>>")
    def levels(n):
        return [(x.level, x.k, round(x.r, 9)) for x in schedule.build(n)]

    n = read(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("library")).agg(F.greatest(F.count("*"), F.lit(2)).alias("n"))
    return n.withColumn("x", F.explode(levels("n"))).select("library", "n", "x.level", "x.k", "x.r")


@query(f"WITH {AXIS} SELECT vec_id, CAST(c AS DOUBLE) AS c, round(r, 9) AS r, round(pi() * (1 - pow(1 - r / pi(), c)), 9) AS next_r, pi() * (1 - pow(1 - r / pi(), c)) > r AS grows FROM x, (VALUES (1.5), (2.0), (3.0)) v(c)")
def radius_map(spark, d):
    """The radius one level up from every vector's angle to the first axis, for three growths."""
    rows = axis_angles(spark, d).withColumn("c", F.explode(F.array(*map(F.lit, (1.5, 2.0, 3.0)))))
    up = schedule.next_radius(F.col("r"), F.col("c"))
    return rows.select("vec_id", "c", F.round("r", 9).alias("r"), F.round(up, 9).alias("next_r"), (up > F.col("r")).alias("grows"))


@query(f"WITH {P.GRAPH} SELECT * FROM pairs")
def pairs_type2_form(spark, d):
    return P.form_pairs(spark, d)


@query(f"WITH {P.GRAPH} SELECT ft, fs, CAST(bt AS VARCHAR) || ':' || CAST(bs AS VARCHAR) AS graph, CAST(1 AS BIGINT) AS n_graphs FROM pairs")
def map_seed(spark, d):
    one = F.col("graphs")[0][0]
    return subgraph.seed(P.form_pairs(spark, d)).select("ft", "fs", F.concat_ws(":", one["bt"], one["bs"]).alias("graph"), F.size("graphs").cast("long").alias("n_graphs"))


@query(f"WITH {P.GRAPH} SELECT * FROM links")
def pair_links(spark, d):
    return P.graph(spark, d)[1]


@query(f"""WITH RECURSIVE {P.GRAPH}, rev AS (SELECT src, dst FROM de UNION SELECT dst, src FROM de)
    SELECT count(*) AS n_links FROM (SELECT DISTINCT p.ft, p.fs, p.bt, p.bs, q.bt, q.bs FROM pairs p JOIN te ON te.src = p.bt JOIN rev ON rev.src = p.bs JOIN pairs q ON q.ft = p.ft AND q.fs = p.fs AND q.bt = te.dst AND q.bs = rev.dst)""")
def pair_links_any(spark, d):
    pairs, _, et, es = P.graph(spark, d)
    return subgraph.pair_links(pairs, et, es, "any").agg(F.count("*").alias("n_links"))


PIECED = f"WITH RECURSIVE {P.GRAPH}, {P.BOTH}, {P.REACH}, {P.PIECES}"


@query(f"{PIECED} SELECT * FROM pieces")
def subgraphs(spark, d):
    pairs, links, _, _ = P.graph(spark, d)
    return subgraph.merge(pairs, links).select("ft", "fs", "bt", "bs", "sg.top_bt", "sg.top_bs")


@query(f"{PIECED} SELECT * FROM pieces")
def subgraphs_large(spark, d):
    """The path for groups beyond one task, on all groups."""
    pairs, links, _, _ = P.graph(spark, d)
    return subgraph.merge_large(pairs, links)


@query()
def subgraphs_pairwise(spark, d):
    pairs, _, et, es = P.graph(spark, d)
    return subgraph.merge_pairwise(pairs, et, es).select("ft", "fs", "bt", "bs", "sg.top_bt", "sg.top_bs")


@query(f"{PIECED} SELECT * FROM pieces")
def subgraphs_recursive(spark, d):
    """Exploration from every seed pair; rounds are as many as the widest piece's diameter."""
    from ..plans.storage import materialize

    pairs, links, _, _ = P.graph(spark, d)
    own = pairs.select("ft", "fs", "bt", "bs").distinct()
    links = materialize(links)
    ways = materialize(links.unionByName(links.select("ft", "fs", F.col("ct").alias("bt"), F.col("cs").alias("bs"), F.col("bt").alias("ct"), F.col("bs").alias("cs"))).distinct())
    now = materialize(own.select("*", F.struct("bt", "bs").alias("top")))
    while True:
        better = now.join(ways, ["ft", "fs", "bt", "bs"]).select("ft", "fs", F.col("ct").alias("bt"), F.col("cs").alias("bs"), "top")
        new = materialize(now.unionByName(better).groupBy("ft", "fs", "bt", "bs").agg(F.min("top").alias("top")))
        if not new.join(now, ["ft", "fs", "bt", "bs", "top"], "left_anti").limit(1).count():
            return new.select("ft", "fs", "bt", "bs", F.col("top.bt").alias("top_bt"), F.col("top.bs").alias("top_bs"))
        now = new


def sims(spark: SparkSession, d: str, cover: str = "matched") -> DataFrame:
    pairs, links, et, _ = P.graph(spark, d)
    fn = graphs.functions(P.item_blocks(spark, d), et)
    return ranking.coverage(pairs, links, fn, et if cover == "induced" else None)


@query(f"WITH {P.GRAPH}, {P.SIZE}, {P.SIMS} SELECT * FROM sims")
def sim_coverage(spark, d):
    return sims(spark, d)


@query(f"""WITH {P.GRAPH}, {P.SIZE}, m AS (SELECT DISTINCT ft, fs, bt FROM pairs),
    e AS (SELECT a.ft, a.fs, count(*) AS n_edges FROM m a JOIN (SELECT DISTINCT src, dst FROM te) te ON te.src = a.bt JOIN m b ON b.ft = a.ft AND b.fs = a.fs AND b.bt = te.dst GROUP BY 1, 2),
    n AS (SELECT ft, fs, count(*) AS n_nodes FROM m GROUP BY 1, 2)
    SELECT n.ft, n.fs, n_nodes, coalesce(n_edges, 0) AS n_edges, round((n_nodes + coalesce(n_edges, 0)) / size, 6) AS sim FROM n LEFT JOIN e USING (ft, fs) JOIN fsize ON fn_id = n.ft""")
def sim_induced(spark, d):
    return sims(spark, d, "induced")


@query(f"WITH {P.GRAPH} SELECT ft, fs, count(*) AS m FROM pairs GROUP BY 1, 2 HAVING count(*) >= 2")
def min_pairs_filter(spark, d):
    return P.form_pairs(spark, d).groupBy("ft", "fs").agg(F.count("*").alias("m")).where("m >= 2")


@query(f"WITH {P.GRAPH} SELECT ft, bt, fs, bs FROM (SELECT *, row_number() OVER (PARTITION BY ft, fs, bt ORDER BY bs) AS i, row_number() OVER (PARTITION BY ft, fs, bs ORDER BY bt) AS j FROM pairs) WHERE i = 1 AND j = 1")
def injective_pairs(spark, d):
    return subgraph.injective(P.form_pairs(spark, d).withColumn("cos", F.lit(1.0))).select("ft", "bt", "fs", "bs")


RANKED = f"WITH RECURSIVE {P.GRAPH}, {P.SIZE}, {P.SIMS}, ranked AS (SELECT *, row_number() OVER (PARTITION BY ft ORDER BY sim DESC, fs) AS rnk FROM sims)"


@query(f"{RANKED} SELECT * FROM ranked WHERE rnk <= 10")
def ranked_functions(spark, d):
    return ranking.top(sims(spark, d), 10)


@query(f"""{PIECED}, {P.SIZE}, {P.SIMS}, g AS (SELECT ft, fs, count(DISTINCT (top_bt, top_bs)) AS n_subgraphs FROM pieces GROUP BY 1, 2)
    SELECT ft, fs, sim, n_nodes, n_edges, n_subgraphs, row_number() OVER (PARTITION BY ft ORDER BY sim DESC, fs) AS rnk FROM sims JOIN g USING (ft, fs)""")
def clone_search(spark, d):
    """The whole method: every benchmark item against all documents, with pieces and ranks."""
    pairs, links, et, _ = P.graph(spark, d)
    fn = graphs.functions(P.item_blocks(spark, d), et)
    pieces = subgraph.merge(pairs, links).groupBy("ft", "fs").agg(F.countDistinct("sg").alias("n_subgraphs"))
    both = ranking.coverage(pairs, links, fn).join(pieces, ["ft", "fs"])
    return ranking.top(both, None).select("ft", "fs", "sim", "n_nodes", "n_edges", "n_subgraphs", "rnk")


@query(f"""{PIECED} SELECT ft, bt, count(DISTINCT fs) AS n_sources, count(DISTINCT (fs, top_bt, top_bs)) AS n_pieces, string_agg(DISTINCT CAST(fs AS VARCHAR), ',' ORDER BY CAST(fs AS VARCHAR)) AS sources FROM pieces GROUP BY 1, 2""")
def target_decomposition(spark, d):
    pairs, links, _, _ = P.graph(spark, d)
    m = subgraph.merge(pairs, links)
    return m.groupBy("ft", "bt").agg(F.countDistinct("fs").alias("n_sources"), F.countDistinct("fs", "sg").alias("n_pieces"), F.array_join(F.array_sort(F.collect_set(F.col("fs").cast("string"))), ",").alias("sources"))

