"""Labelled data, baselines, accuracy and cost measures, statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import text as T
from ..operators import baselines as BL
from ..operators import clones, graphs, metrics, overlap, ranking, stats, subgraph, truth
from ..plans.storage import materialize
from ..sources.tables import read
from . import parts as P
from . import query
from .search import EXACT, FQ, FOREST, SIGS, built, located, sigs, vector_knn

TRUTH = f"""tok AS MATERIALIZED (SELECT DISTINCT doc_id AS fn_id, unnest({P.tokens_sql("lower(coalesce(text, ''))")}) AS token FROM documents), tn AS (SELECT fn_id, count(*) AS m FROM tok GROUP BY 1),
    truth AS MATERIALIZED (SELECT ft, fs, round(i / (a.m + b.m - i), 6) AS sim FROM (SELECT x.fn_id AS ft, y.fn_id AS fs, count(*) AS i FROM tok x JOIN tok y ON x.token = y.token AND x.fn_id <> y.fn_id GROUP BY 1, 2) p
        JOIN tn a ON a.fn_id = ft JOIN tn b ON b.fn_id = fs WHERE round(i / (a.m + b.m - i), 6) >= 0.4)"""


def near_copies(spark: SparkSession, d: str) -> DataFrame:
    return truth.build(read(spark, d, "documents"))


@query(f"WITH {TRUTH} SELECT * FROM truth")
def truth_pairs(spark, d):
    return near_copies(spark, d)


@query(f"WITH {TRUTH} SELECT ft, count(*) AS n_clones, max(sim) AS best, min(sim) AS worst FROM truth GROUP BY ft")
def truth_one_to_many(spark, d):
    return near_copies(spark, d).groupBy("ft").agg(F.count("*").alias("n_clones"), F.max("sim").alias("best"), F.min("sim").alias("worst"))


@query("SELECT item_id AS ft, doc_id AS fs, CAST(1 AS DOUBLE) AS sim FROM benchmark b JOIN documents d ON contains(d.text, b.text) WHERE length(b.text) > 0")
def truth_planted(spark, d):
    return truth.planted(read(spark, d, "benchmark"), read(spark, d, "documents"))


# --- every document against all others, by the full method; the SQL still takes every tenth document as a target (REPLY_r01.md) ---

SELF = f"{P.DB}, tb AS (SELECT * FROM db WHERE fn_id % 10 = 0), {P.DE}, te AS (SELECT * FROM de WHERE fn_id % 10 = 0), {P.PAIRS.replace('WHERE s.form', 'WHERE s.fn_id <> t.fn_id AND s.form')}, {P.LINKS}, {P.SIZE}, {P.SIMS}"
LIB = "lib AS (SELECT doc_id AS ft, lang AS lib FROM documents WHERE doc_id % 10 = 0), universe AS (SELECT lib, count(*) * ((SELECT count(*) FROM documents) - 1) AS total FROM lib GROUP BY 1)"
ALIGNED = f"""WITH {SELF}, {TRUTH}, {LIB}, aligned AS MATERIALIZED (SELECT lib, ft, coalesce(s.fs, t.fs) AS fs, coalesce(s.sim, 0) AS score, CASE WHEN t.fs IS NULL THEN 0 ELSE 1 END AS rel
    FROM (SELECT ft, fs, sim FROM sims) s FULL JOIN (SELECT * FROM truth WHERE ft % 10 = 0) t USING (ft, fs) JOIN lib USING (ft)),
    steps AS (SELECT lib, score, sum(p) AS p, sum(n) AS n FROM (SELECT lib, score, rel AS p, 1 - rel AS n FROM aligned UNION ALL SELECT lib, 0, 0, total - (SELECT count(*) FROM aligned a WHERE a.lib = u.lib) FROM universe u) GROUP BY 1, 2)"""


def self_search(spark: SparkSession, d: str, level: str | None = None) -> DataFrame:
    """(ft, fs, score) of every document against all others; by form, or by normal form at a level."""
    b = P.doc_blocks(spark, d)
    key = "form"
    if level:
        b, key = clones.normal_form(b, level), "norm"
    e = graphs.text_edges(b)
    pairs = materialize(clones.equal_pairs(b, b, key).where("ft <> fs"))
    links = subgraph.pair_links(pairs, e, e)
    return ranking.coverage(pairs, links, graphs.functions(b, e)).select("ft", "fs", F.col("sim").alias("score"))


def libraries(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    docs = read(spark, d, "documents")
    lib = docs.select(F.col("doc_id").alias("ft"), F.col("lang").alias("lib"))
    n = docs.count()
    return lib, lib.groupBy("lib").agg((F.count("*") * (n - 1)).alias("total"))


def aligned(spark: SparkSession, d: str, scored: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    lib, universe = libraries(spark, d)
    scored = self_search(spark, d) if scored is None else scored
    return materialize(metrics.align(scored, near_copies(spark, d), lib)), universe


AUROC = "SELECT lib, round(sum(p * (below + n / 2)) / nullif(sum(p) * sum(n), 0), 6) AS auroc FROM (SELECT *, coalesce(sum(n) OVER (PARTITION BY lib ORDER BY score ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS below FROM steps) GROUP BY lib"
AUPR = "SELECT lib, round(sum(p * tp / nullif(al, 0)) / nullif(sum(p), 0), 6) AS aupr FROM (SELECT *, sum(p) OVER w AS tp, sum(p + n) OVER w AS al FROM steps WINDOW w AS (PARTITION BY lib ORDER BY score DESC ROWS UNBOUNDED PRECEDING)) GROUP BY lib"
MAP = """SELECT lib, round(avg(coalesce(g, 0) / least(10, m)), 6) AS map10 FROM (SELECT lib, ft, sum(rel) AS m FROM aligned GROUP BY 1, 2 HAVING sum(rel) > 0) t
    LEFT JOIN (SELECT ft, sum(rel * run / r) AS g FROM (SELECT *, sum(rel) OVER (PARTITION BY ft ORDER BY r) AS run FROM (SELECT *, row_number() OVER (PARTITION BY ft ORDER BY score DESC, fs) AS r FROM aligned WHERE score > 0) WHERE r <= 10) GROUP BY ft) USING (ft) GROUP BY lib"""


@query(f"{ALIGNED} {AUROC}")
def auroc(spark, d):
    return metrics.auroc(metrics.curve(*aligned(spark, d)))


@query(f"{ALIGNED} {AUPR}")
def aupr(spark, d):
    return metrics.aupr(metrics.curve(*aligned(spark, d)))


@query(f"{ALIGNED} {MAP}")
def map_at_10(spark, d):
    return metrics.map_at(aligned(spark, d)[0])


PRF = "SELECT lib, CAST(tp AS BIGINT) AS tp, CAST(got AS BIGINT) AS got, CAST(m AS BIGINT) AS true, round(tp / nullif(got, 0), 6) AS precision, round(tp / nullif(m, 0), 6) AS recall, round(({b} + 1) * tp / nullif({b} * m + got, 0), 6) AS f FROM (SELECT lib, sum(CASE WHEN score >= 0.3 THEN rel ELSE 0 END) AS tp, sum(CASE WHEN score >= 0.3 THEN 1 ELSE 0 END) AS got, sum(rel) AS m FROM aligned GROUP BY lib)"


@query(f"{ALIGNED} {PRF.format(b=1)}")
def prf(spark, d):
    return metrics.prf(aligned(spark, d)[0], 0.3)


@query(f"{ALIGNED} {PRF.format(b=4)}")
def f2(spark, d):
    return metrics.prf(aligned(spark, d)[0], 0.3, 2)


THETAS = [round(0.1 * i, 1) for i in range(1, 10)]


@query(f"{ALIGNED} SELECT lib, CAST(theta AS DOUBLE) AS theta, round(sum(CASE WHEN score >= theta THEN rel ELSE 0 END) / nullif(sum(CASE WHEN score >= theta THEN 1 ELSE 0 END), 0), 6) AS precision, round(sum(CASE WHEN score >= theta THEN rel ELSE 0 END) / nullif(sum(rel), 0), 6) AS recall FROM aligned, (SELECT unnest({THETAS}::DOUBLE[]) AS theta) GROUP BY lib, theta")
def threshold_sweep(spark, d):
    return metrics.sweep(aligned(spark, d)[0], THETAS)


# --- baselines: benchmark items against documents ---


def pair_of_graphs(spark: SparkSession, d: str) -> tuple[BL.Graphs, BL.Graphs, int]:
    t, s = P.normed(P.item_blocks(spark, d)), P.normed(P.doc_blocks(spark, d))
    # blocks are cut at what lies between tokens, so a function's tokens are those of its text
    whole = lambda table, key: read(spark, d, table).select(F.col(key).alias("fn_id"), T.specific_norm(F.col("text")).alias("norm")).select("fn_id", clones.words("norm").alias("tokens"))
    return BL.Graphs(t, graphs.text_edges(t), whole("benchmark", "item_id")), BL.Graphs(s, graphs.text_edges(s), whole("documents", "doc_id")), read(spark, d, "documents").count()


TOKS = "{x}k AS MATERIALIZED (SELECT fn_id, flatten(list({norm} ORDER BY pos)) AS k FROM {x} GROUP BY fn_id)"
BASE = f"{P.DB}, {P.TB}, {P.DE}, {P.TE}, {TOKS.format(x='db', norm=P.norm_sql('raw', 'specific'))}, {TOKS.format(x='tb', norm=P.norm_sql('raw', 'specific'))}"
GRAMS = {
    "ngram": "SELECT fn_id, 'n:' || unnest(list_transform(range(1, len(k) - 1), lambda i: array_to_string(k[i:i+2], ' '))) AS feature FROM {x}k",
    "nperm": "SELECT fn_id, 'p:' || unnest(list_transform(range(1, len(k) - 1), lambda i: array_to_string(list_sort(k[i:i+2]), ' '))) AS feature FROM {x}k",
    "constant": "SELECT fn_id, 'k:' || unnest(regexp_extract_all(raw, '[0-9]+|[A-Z][a-z]+')) AS feature FROM {x}",
}
PATHS = """{x}e AS MATERIALIZED (SELECT DISTINCT fn_id, src, dst FROM {e} WHERE src <> dst), {x}u AS (SELECT fn_id, src AS u, dst AS v FROM {x}e UNION SELECT fn_id, dst, src FROM {x}e),
    {x}t AS (SELECT DISTINCT fn_id, list_sort([a.u, a.v, b.v]) AS t FROM {x}u a JOIN {x}u b USING (fn_id, u) WHERE a.v < b.v),
    {x}g AS MATERIALIZED (SELECT t.fn_id, t[1] AS a, t[2] AS b, t[3] AS c, sum(CASE WHEN src = t[1] AND dst = t[2] THEN 1 WHEN src = t[2] AND dst = t[1] THEN 2 WHEN src = t[1] AND dst = t[3] THEN 4 WHEN src = t[3] AND dst = t[1] THEN 8 WHEN src = t[2] AND dst = t[3] THEN 16 ELSE 32 END) AS code FROM {x}t t JOIN {x}e e ON e.fn_id = t.fn_id AND list_contains(t, src) AND list_contains(t, dst) GROUP BY ALL)"""
SHAPE = f"CAST({BL.CANONICAL}[CAST(code AS BIGINT) + 1] AS VARCHAR)"
COLOUR = f"CASE WHEN len({P.norm_sql('raw', 'specific')}) = 0 THEN '0' ELSE substr(md5(array_to_string(list_sort(list_distinct(list_transform({P.norm_sql('raw', 'specific')}, lambda z: substr(z, 1, 1)))), '')), 1, 1) END"
GRAPHLETS = {
    "graphlet": f"SELECT fn_id, 't:' || {SHAPE} AS feature FROM {{x}}g",
    "graphlet_ext": f"SELECT g.fn_id, 'e:' || {SHAPE} || ':' || CAST(CAST(least(3, p.d + q.d + r.d - 2 * bit_count(CAST(code AS BIGINT))) AS BIGINT) AS VARCHAR) AS feature FROM {{x}}g g JOIN {{x}}d p ON p.v = a JOIN {{x}}d q ON q.v = b JOIN {{x}}d r ON r.v = c",
    "graphlet_col": f"SELECT g.fn_id, 'c:' || {SHAPE} || ':' || array_to_string(list_sort([p.c, q.c, r.c]), '') AS feature FROM {{x}}g g JOIN {{x}}c p ON p.v = a JOIN {{x}}c q ON q.v = b JOIN {{x}}c r ON r.v = g.c",
}


def bags_sql(names: list[str]) -> str:
    out = [BASE]
    if any(n in GRAPHLETS for n in names):
        for x, e in (("db", "de"), ("tb", "te")):
            out.append(PATHS.format(x=x, e=e))
            out.append(f"{x}d AS (SELECT v, count(*) AS d FROM (SELECT unnest([src, dst]) AS v FROM {e} WHERE src <> dst) GROUP BY v), {x}c AS MATERIALIZED (SELECT block_id AS v, {COLOUR} AS c FROM {x})")
    for x in ("db", "tb"):
        out.append(f"{x}bag AS MATERIALIZED (SELECT fn_id, feature, count(*) AS w FROM ({' UNION ALL '.join(({**GRAMS, **GRAPHLETS})[n].format(x=x) for n in names)}) GROUP BY ALL)")
    return ", ".join(out)


def score_sql(tag: str = "") -> str:
    return f"""idf{tag} AS (SELECT feature, ln(((SELECT count(*) FROM documents) + 1.0) / count(*)) AS idf FROM db{tag}bag GROUP BY 1),
    tx{tag} AS (SELECT fn_id, feature, w * idf AS x FROM tb{tag}bag JOIN idf{tag} USING (feature)), sx{tag} AS (SELECT fn_id, feature, w * idf AS x FROM db{tag}bag JOIN idf{tag} USING (feature)),
    tn{tag} AS (SELECT fn_id, sqrt(sum(x * x)) AS n FROM tx{tag} GROUP BY 1), sn{tag} AS (SELECT fn_id, sqrt(sum(x * x)) AS n FROM sx{tag} GROUP BY 1),
    scores{tag} AS (SELECT ft, fs, score FROM (SELECT ft, fs, round(dot / nullif(tn{tag}.n * sn{tag}.n, 0), 6) AS score FROM (SELECT t.fn_id AS ft, s.fn_id AS fs, sum(t.x * s.x) AS dot FROM tx{tag} t JOIN sx{tag} s USING (feature) GROUP BY 1, 2) JOIN tn{tag} ON tn{tag}.fn_id = ft JOIN sn{tag} ON sn{tag}.fn_id = fs) WHERE score > 0)"""


PARTS_OF = {"mix_gram": ["ngram", "nperm"], "mix_graph": ["graphlet", "graphlet_ext", "graphlet_col"]}
TOP = "SELECT ft, fs, score, rnk FROM (SELECT *, row_number() OVER (PARTITION BY ft ORDER BY score DESC, fs) AS rnk FROM scores) WHERE rnk <= 10"


def _baseline(name):
    @query(f"WITH {bags_sql(PARTS_OF.get(name, [name]))}, {score_sql()} {TOP}", f"bl_{name}")
    def run(spark, d):
        return BL.rank(BL.by_features(name, *pair_of_graphs(spark, d)))


for _name in BL.FEATURES:
    _baseline(_name)


def scores_of(name: str) -> str:
    return f"(WITH {bags_sql(PARTS_OF.get(name, [name]))}, {score_sql()} SELECT ft, fs, CAST(round(score * 1000000) AS BIGINT) AS score FROM scores)"


@query(f"WITH scores AS (SELECT coalesce(a.ft, b.ft) AS ft, coalesce(a.fs, b.fs) AS fs, round((coalesce(a.score, 0) + coalesce(b.score, 0)) / 2.0) / 1000000 AS score FROM {scores_of('mix_gram')} a FULL JOIN {scores_of('graphlet')} b ON a.ft = b.ft AND a.fs = b.fs) {TOP}")
def bl_composite(spark, d):
    return BL.rank(BL.composite(*pair_of_graphs(spark, d)))


@query()
def bl_lsh_region(spark, d):
    t, s, _ = pair_of_graphs(spark, d)
    return BL.rank(BL.region_lsh(t, s))


REGIONS = "{x}r AS MATERIALIZED (SELECT fn_id, CAST(o // 5 AS BIGINT) AS region, k[o + 1:o + 10] AS f FROM (SELECT fn_id, k, unnest(range(0, greatest(0, len(k) - 10) + 1, 5)) AS o FROM {x}k WHERE len(k) > 0))"


@query(f"""WITH {BASE}, {REGIONS.format(x='db')}, {REGIONS.format(x='tb')}, sl AS (SELECT fn_id, region, feature, count(*) AS w FROM (SELECT fn_id, region, unnest(f) AS feature FROM dbr) GROUP BY ALL),
    tl AS (SELECT fn_id, region, feature, count(*) AS w FROM (SELECT fn_id, region, unnest(f) AS feature FROM tbr) GROUP BY ALL), mid AS (SELECT feature, median(w) AS mid FROM sl GROUP BY 1),
    so AS MATERIALIZED (SELECT fn_id, region, feature FROM sl JOIN mid USING (feature) WHERE w >= mid), tt AS MATERIALIZED (SELECT fn_id, region, feature FROM tl JOIN mid USING (feature) WHERE w >= mid),
    hit AS (SELECT t.fn_id AS ft, t.region AS rt, s.fn_id AS fs, s.region AS rs, count(*) AS m FROM tt t JOIN so s USING (feature) GROUP BY ALL HAVING count(*) * (count(*) - 1) / 2 >= 6),
    scores AS (SELECT ft, fs, round(count(DISTINCT rt) / any_value(m), 6) AS score FROM hit JOIN (SELECT fn_id AS ft, count(*) AS m FROM tbr GROUP BY 1) USING (ft) GROUP BY 1, 2) {TOP}""".replace("any_value(m), 6", "max(tot), 6").replace("count(*) AS m FROM tbr", "count(*) AS tot FROM tbr"))
def bl_feature_pair(spark, d):
    t, s, _ = pair_of_graphs(spark, d)
    return BL.rank(BL.feature_pairs(t, s))


CODE = f"array_to_string(list_transform({P.norm_sql('raw', 'specific')}, lambda z: substr(md5(z), 1, 1)), '')"


def _tracelets(x: str, e: str) -> str:
    return f"""{x}l AS MATERIALIZED (SELECT block_id, {CODE} AS s FROM {x}), {x}p AS MATERIALIZED (SELECT DISTINCT a.fn_id, p.s || '/' || q.s || '/' || r.s AS code FROM (SELECT DISTINCT fn_id, src, dst FROM {e} WHERE src <> dst) a
        JOIN (SELECT DISTINCT fn_id, src, dst FROM {e} WHERE src <> dst) b ON b.fn_id = a.fn_id AND b.src = a.dst JOIN {x}l p ON p.block_id = a.src JOIN {x}l q ON q.block_id = a.dst JOIN {x}l r ON r.block_id = b.dst)"""


@query(f"""WITH {BASE}, {_tracelets('db', 'de')}, {_tracelets('tb', 'te')}, near AS (SELECT DISTINCT t.fn_id AS ft, s.fn_id AS fs, t.code AS x FROM tbp t JOIN dbp s ON substr(t.code, 1, 2) = substr(s.code, 1, 2)
        AND length(t.code) >= 0.8 * length(s.code) AND length(s.code) >= 0.8 * length(t.code) WHERE 1 - levenshtein(t.code, s.code) / greatest(length(t.code), length(s.code)) >= 0.8),
    scores AS (SELECT ft, fs, round(count(*) / max(m), 6) AS score FROM near JOIN (SELECT fn_id AS ft, count(*) AS m FROM tbp GROUP BY 1) USING (ft) GROUP BY 1, 2) {TOP}""")
def bl_tracelet(spark, d):
    t, s, _ = pair_of_graphs(spark, d)
    return BL.rank(BL.tracelet(t, s))


# --- statistics ---

BLOCKS = f"WITH {P.DB}, c AS (SELECT fn_id, count(*) AS v FROM db GROUP BY 1)"


def block_counts(spark: SparkSession, d: str) -> DataFrame:
    return P.doc_blocks(spark, d).groupBy("fn_id").agg(F.count("*").alias("v"))


EDF = "SELECT v AS value, n, round(sum(n) OVER (ORDER BY v) / sum(n) OVER (), 6) AS edf FROM (SELECT v, count(*) AS n FROM c GROUP BY v)"


@query(f"{BLOCKS} {EDF}")
def edf_blocks(spark, d):
    return stats.edf(block_counts(spark, d), "v")


@query(f"WITH {TRUTH}, c AS (SELECT sim AS v FROM truth) {EDF}")
def edf_truth(spark, d):
    return stats.edf(near_copies(spark, d).withColumnRenamed("sim", "v"), "v")


@query(f"{BLOCKS} SELECT CAST(least(floor(v / 4.0), 9) AS BIGINT) AS bin, count(*) AS n FROM c WHERE v <= 40 GROUP BY 1")
def hist_blocks(spark, d):
    return stats.histogram(block_counts(spark, d), "v", 0, 40, 10)


@query(f"{BLOCKS} SELECT CAST(x AS DOUBLE) AS x, round(sum(exp(-0.5 * pow((x - v) / 3.0, 2))) / (count(*) * 3.0 * sqrt(2 * pi())), 6) AS density FROM (SELECT v FROM c WHERE v < 40), range(0, 41, 4) g(x) GROUP BY x")
def kde_blocks(spark, d):
    return stats.kde(block_counts(spark, d).where("v < 40").groupBy(F.col("v").alias("value")).agg(F.count("*").alias("n")), list(range(0, 41, 4)), 3.0)


@query(f"{EXACT} SELECT a, b, cos FROM knn WHERE rnk = 20")
def nn20(spark, d):
    return vector_knn(spark, d, 20).where("rnk = 20").select("a", "b", "cos")


PRECISION = f"""WITH {P.DB}, {", ".join(f"h{i} AS (SELECT fn_id, md5(array_to_string({P.norm_sql('raw', lv)}, ' ')) AS h FROM db)" for i, lv in enumerate(("none", "specific", "type", "root")))}, {TRUTH},
    m AS (SELECT doc_id AS fn_id, source AS unit FROM documents),
    hits AS ({" UNION ALL ".join(f"SELECT '{lv}' AS level, x.fn_id AS ft, y.fn_id AS fs FROM h{i} x JOIN h{i} y ON x.h = y.h AND x.fn_id <> y.fn_id WHERE x.fn_id % 10 = 0 GROUP BY 2, 3" for i, lv in enumerate(("none", "specific", "type", "root")))}),
    samples AS MATERIALIZED (SELECT unit, level, round(avg(CASE WHEN t.ft IS NULL THEN 0 ELSE 1 END), 6) AS precision FROM hits JOIN m ON m.fn_id = hits.ft LEFT JOIN truth t ON t.ft = hits.ft AND t.fs = hits.fs GROUP BY 1, 2)"""


def hash_hits(blocks: DataFrame, true: truth.Classes) -> DataFrame:
    """(ft, n, good): documents that share a strong hash of a block with ft, and those of them that are true clones.

    Documents with the same shared hashes are one class. Classes are met instead of documents, in cells that count them, and true
    pairs are those of classes of equal token sets, of which each two classes by hash are compared once.
    """
    h = materialize(blocks.groupBy("fn_id").agg(F.collect_set(F.xxhash64(F.md5("norm"))).alias("s")).withColumn("m", F.size("s")))
    own = overlap.packed(h).where("length(common) + length(rare) > 0").withColumn("k", F.md5(F.concat("common", "rare")))
    own = materialize(own)
    sets = materialize(own.groupBy("k").agg(F.min("fn_id").alias("c"), F.count("*").alias("n"), *[F.any_value(x).alias(x) for x in ("m", "common", "rare")]))
    member = own.select("fn_id", "k").join(sets.select("k", F.col("c").alias("h")), "k").join(true.members.withColumnRenamed("c", "t"), "fn_id", "left")
    member = materialize(member.select("fn_id", "h", "t"))
    # documents of one class by tokens and one by hashes are alike in all that is asked
    some = materialize(member.where("t is not null").groupBy("t", "h").agg(F.count("*").alias("n")))
    one, two = (some.select(F.col("t").alias(t), F.col("h").alias(x), F.col("n").alias(n)) for t, x, n in (("a", "x", "nx"), ("b", "y", "ny")))
    across = true.pairs.select("a", "b").join(one, "a").join(two, "b")
    within = one.join(two.withColumn("a", F.col("b")), "a").where("x < y").select(*across.columns)
    meet = materialize(across.unionByName(within))
    asked = meet.where("x <> y").select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct()
    shared = overlap.sharing(asked, sets).unionByName(sets.select(F.col("c").alias("x"), F.col("c").alias("y")))
    hit = meet.withColumn("lo", F.least("x", "y")).withColumn("hi", F.greatest("x", "y")).join(shared.select(F.col("x").alias("lo"), F.col("y").alias("hi")), ["lo", "hi"])
    good = hit.select(F.col("a").alias("t"), F.col("x").alias("h"), F.col("ny").alias("g")).unionByName(hit.select(F.col("b").alias("t"), F.col("y").alias("h"), F.col("nx").alias("g")))
    good = good.unionByName(some.select("t", "h", (F.col("n") - 1).alias("g"))).groupBy("t", "h").agg(F.sum("g").alias("good"))
    met = overlap.unions(sets).select(F.col("c").alias("h"), (F.col("n") - 1).alias("n")).where("n > 0")
    return member.join(met, "h").join(good, ["t", "h"], "left").select(F.col("fn_id").alias("ft"), "n", F.coalesce("good", F.lit(0)).cast("long").alias("good"))


def precisions(spark: SparkSession, d: str) -> DataFrame:
    """(unit, level, precision): strong-hash clones of all documents' blocks, by source and level."""
    docs = read(spark, d, "documents").select(F.col("doc_id").alias("ft"), F.col("source").alias("unit"))
    true = truth.classes(read(spark, d, "documents"))
    out = None
    for level in ("none", "specific", "type", "root"):
        got = hash_hits(clones.normal_form(P.doc_blocks(spark, d), level), true)
        one = got.join(docs, "ft").groupBy("unit").agg(F.round(F.sum("good") / F.sum("n"), 6).alias("precision")).select("unit", F.lit(level).alias("level"), "precision")
        one = materialize(one)
        out = one if out is None else out.unionByName(one)
    return out


@query(f"{PRECISION} SELECT * FROM samples")
def w_norm_precision(spark, d):
    return precisions(spark, d)


@query(f"""{PRECISION}, g AS (SELECT level, count(*) AS n, sum(precision) AS s, sum(precision * precision) AS q FROM samples GROUP BY 1), t AS (SELECT sum(n) AS n, count(*) AS k, sum(s) AS s, sum(q) AS q, sum(s * s / n) AS b FROM g)
    SELECT k - 1 AS df1, CAST(n - k AS BIGINT) AS df2, round(((b - s * s / n) / (k - 1)) / nullif((q - b) / (n - k), 0), 4) AS f FROM t""", "anova_f")
def anova_f(spark, d):
    return stats.anova(precisions(spark, d), "level", "precision").drop("p")


@query(f"""{PRECISION} SELECT x.level AS a, y.level AS b, count(*) AS n, round(avg(x.precision - y.precision) / nullif(stddev_samp(x.precision - y.precision) / sqrt(count(*)), 0), 4) AS t FROM samples x JOIN samples y ON x.unit = y.unit AND x.level < y.level GROUP BY 1, 2""")
def paired_t(spark, d):
    return stats.paired_t(precisions(spark, d), "unit", "level", "precision").select("a", "b", "n", "t")


@query()
def w_norm_anova(spark, d):
    return stats.anova(precisions(spark, d), "level", "precision")


@query()
def w_norm_ttest(spark, d):
    return stats.paired_t(precisions(spark, d), "unit", "level", "precision")


@query(f"{BLOCKS}, x AS (SELECT v, len(text) AS y FROM c JOIN documents ON doc_id = fn_id) SELECT round(regr_intercept(y, v), 4) AS c0, round(regr_slope(y, v), 4) AS c1 FROM x")
def poly_smooth(spark, d):
    x = block_counts(spark, d).join(read(spark, d, "documents").select(F.col("doc_id").alias("fn_id"), F.length("text").alias("y")), "fn_id")
    c = stats.polyfit(x, "v", "y", 1)
    return spark.createDataFrame([(round(c[0], 4), round(c[1], 4))], "c0 double, c1 double")


# --- costs ---


@query(f"WITH {FOREST} SELECT tree, CAST((SELECT count(*) FROM nodes n WHERE n.tree = p.tree) AS BIGINT) AS n_nodes, count(*) AS n_postings, CAST(sum(length(prefix)) AS BIGINT) AS prefix_bits FROM post p GROUP BY tree")
def index_space(spark, d):
    _, nodes, post = built(spark, d)
    n = nodes.groupBy("tree").agg(F.count("*").alias("n_nodes"))
    return post.groupBy("tree").agg(F.count("*").alias("n_postings"), F.sum(F.length("prefix")).alias("prefix_bits")).join(n, "tree").select("tree", "n_nodes", "n_postings", "prefix_bits")


@query(f"{FQ} SELECT loc.id AS q, CAST(sum({P.LEVELS[0].level} - loc.level + 1) AS BIGINT) AS nodes_visited, count(*) FILTER (leaf) AS buckets, CAST(coalesce(sum(c) FILTER (leaf), 0) AS BIGINT) AS checked FROM loc LEFT JOIN (SELECT tree, level, prefix, count(*) AS c FROM post GROUP BY ALL) USING (tree, level, prefix) GROUP BY 1")
def query_work(spark, d):
    loc, _, post = located(spark, d, "ascend")
    c = post.groupBy("tree", "level", "prefix").agg(F.count("*").alias("c"))
    both = loc.join(c, ["tree", "level", "prefix"], "left")
    return both.groupBy(F.col("id").alias("q")).agg(F.sum(P.LEVELS[0].level - F.col("level") + 1).alias("nodes_visited"), F.count_if("leaf").alias("buckets"), F.coalesce(F.sum(F.when(F.col("leaf"), F.col("c"))), F.lit(0)).cast("long").alias("checked"))


@query(f"WITH {P.GRAPH}, m AS (SELECT ft, fs, count(*) AS m FROM pairs GROUP BY 1, 2), l AS (SELECT ft, fs, count(*) AS l FROM links GROUP BY 1, 2) SELECT ft, fs, m, m * (m - 1) // 2 AS pairwise_checks, coalesce(l, 0) AS links FROM m LEFT JOIN l USING (ft, fs)")
def merge_work(spark, d):
    pairs, links, _, _ = P.graph(spark, d)
    m = pairs.groupBy("ft", "fs").agg(F.count("*").alias("m"))
    n = links.groupBy("ft", "fs").agg(F.count("*").alias("l"))
    return m.join(n, ["ft", "fs"], "left").select("ft", "fs", "m", F.expr("m * (m - 1) div 2").alias("pairwise_checks"), F.coalesce("l", F.lit(0)).cast("long").alias("links"))


PREFIX_HITS = "SELECT x.vec_id AS a, y.vec_id AS b FROM s x JOIN s y ON substr(x.sig, 1, {k}) = substr(y.sig, 1, {k}) AND x.vec_id <> y.vec_id WHERE x.vec_id % 20 = 0"


@query(f"{EXACT}, {SIGS}, hit AS ({PREFIX_HITS.format(k=3)}) SELECT knn.a, round(avg(CASE WHEN hit.b IS NULL THEN 0 ELSE 1 END), 6) AS recall FROM knn LEFT JOIN hit ON hit.a = knn.a AND hit.b = knn.b WHERE rnk <= 10 GROUP BY knn.a")
def alsh_recall(spark, d):
    """Recall of a three-bit prefix among the ten exact neighbours: the price of one shallow table on evenly sparse points."""
    s = sigs(spark, d).select("id", F.substring("sig", 1, 3).alias("k"))
    found = s.where("id % 20 = 0").select(F.col("id").alias("a"), "k").join(s.select(F.col("id").alias("b"), "k"), "k").where("a <> b")
    return metrics.recall_at(found, vector_knn(spark, d, 10))


@query(f"{EXACT}, {SIGS} SELECT k, round(avg(CASE WHEN substr(x.sig, 1, CAST(k AS BIGINT)) = substr(y.sig, 1, CAST(k AS BIGINT)) THEN 1 ELSE 0 END), 6) AS collided, round(avg(pow(1 - acos(least(1, greatest(-1, cos))) / pi(), k)), 5) AS expected FROM knn JOIN s x ON x.vec_id = a JOIN s y ON y.vec_id = b, range(1, 9) r(k) GROUP BY k")
def ball_properties(spark, d):
    """Share of near pairs that collide in a prefix of k bits, beside what the collision law expects."""
    s = sigs(spark, d)
    both = vector_knn(spark, d, 20).join(s.select(F.col("id").alias("a"), F.col("sig").alias("x")), "a").join(s.select(F.col("id").alias("b"), F.col("sig").alias("y")), "b")
    k = F.explode(F.sequence(F.lit(1).cast("long"), F.lit(8).cast("long")))
    law = F.pow(1 - clones.angle(F.col("cos")) / F.pi(), F.col("k"))
    same = F.when(F.expr("substring(x, 1, int(k)) = substring(y, 1, int(k))"), 1).otherwise(0)
    return both.withColumn("k", k).groupBy("k").agg(F.round(F.avg(same), 6).alias("collided"), F.round(F.avg(law), 5).alias("expected"))


# --- reports ---


@query(f"WITH {P.DB}, {TRUTH}, b AS (SELECT fn_id, count(*) AS b FROM db GROUP BY 1), t AS (SELECT ft, count(*) AS c FROM truth GROUP BY 1) SELECT lang AS library, count(DISTINCT source) AS branches, count(*) AS functions, CAST(sum(coalesce(b, 0)) AS BIGINT) AS blocks, CAST(sum(coalesce(c, 0)) AS BIGINT) AS clone_pairs FROM documents LEFT JOIN b ON b.fn_id = doc_id LEFT JOIN t ON t.ft = doc_id GROUP BY ROLLUP (lang)")
def dataset_summary(spark, d):
    docs = read(spark, d, "documents").select(F.col("doc_id").alias("fn_id"), "lang", "source")
    b = P.doc_blocks(spark, d).groupBy("fn_id").agg(F.count("*").alias("b"))
    t = truth.degrees(read(spark, d, "documents")).withColumnRenamed("ft", "fn_id")
    both = docs.join(b, "fn_id", "left").join(t, "fn_id", "left")
    return both.rollup(F.col("lang").alias("library")).agg(F.countDistinct("source").alias("branches"), F.count("*").alias("functions"), F.sum(F.coalesce("b", F.lit(0))).alias("blocks"), F.sum(F.coalesce("c", F.lit(0))).alias("clone_pairs"))


@query(f"WITH {TRUTH}, x AS (SELECT sim, CASE WHEN a.text = b.text THEN 1 ELSE 0 END AS same FROM truth JOIN documents a ON a.doc_id = ft JOIN documents b ON b.doc_id = fs) SELECT count(*) AS n, round(avg(CASE WHEN sim = 1 THEN 1 ELSE 0 END), 6) AS exact_source, round(avg(same), 6) AS exact_text, round(1 - avg(same), 6) AS inexact FROM x")
def inexact_share(spark, d):
    docs = read(spark, d, "documents").select("doc_id", F.md5("text").alias("h"))
    x = near_copies(spark, d).join(docs.select(F.col("doc_id").alias("ft"), F.col("h").alias("x")), "ft").join(docs.select(F.col("doc_id").alias("fs"), F.col("h").alias("y")), "fs")
    same = F.when(F.col("x") == F.col("y"), 1).otherwise(0)
    return x.agg(F.count("*").alias("n"), F.round(F.avg(F.when(F.col("sim") == 1, 1).otherwise(0)), 6).alias("exact_source"), F.round(F.avg(same), 6).alias("exact_text"), F.round(1 - F.avg(same), 6).alias("inexact"))

