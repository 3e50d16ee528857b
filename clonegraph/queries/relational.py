"""The relational operators around the methods, each on a given table."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import joins
from ..sources.tables import read
from . import query


@query("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_quantity > 45")
def scan_prune(spark, d):
    return read(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1997-01-01 00:00:00' and l_quantity > 45").select("l_orderkey", "l_quantity")


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, value * 2 AS twice FROM events WHERE event_type IS NOT NULL")
def proj_nested(spark, d):
    e = read(spark, d, "events").withColumn("p", F.from_json("props", "k bigint"))
    return e.where("event_type is not null").select("event_id", F.col("p.k").alias("k"), F.expr("value * 2").alias("twice"))


@query("SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '1%' AND o_custkey IS NOT DISTINCT FROM o_custkey AND regexp_matches(o_orderpriority, '[A-Z]+$')")
def filter_mix(spark, d):
    o = read(spark, d, "orders")
    return o.where(F.col("o_totalprice").between(1000, 200000) & F.col("o_orderstatus").isin("F", "O") & F.col("o_orderpriority").like("1%") & F.col("o_custkey").eqNullSafe(F.col("o_custkey")) & F.col("o_orderpriority").rlike("[A-Z]+$")).select("o_orderkey")


JOINED = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON c_custkey = o_custkey"


def _join(name, hint):
    @query(JOINED, name)
    def run(spark, d):
        o, c = read(spark, d, "orders").select("o_orderkey", "o_custkey"), read(spark, d, "customer").select("c_custkey", "c_mktsegment")
        return o.join(c.hint(hint), o.o_custkey == c.c_custkey).select("o_orderkey", "c_mktsegment")


for _name, _hint in (("join_inner_smj", "merge"), ("join_inner_shj", "shuffle_hash")):
    _join(_name, _hint)


@query("SELECT c_custkey, n_name FROM customer JOIN nation ON n_nationkey = c_nationkey")
def join_broadcast(spark, d):
    """Broadcast of a side whose size was checked first; beyond it the planner chooses."""
    return joins.small_side(read(spark, d, "customer").select("c_custkey", "c_nationkey"), read(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name"), ["c_nationkey"], 10000).select("c_custkey", "n_name")


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def join_left(spark, d):
    c, o = read(spark, d, "customer"), read(spark, d, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, l.toxic, d.lang FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def join_full(spark, d):
    return read(spark, d, "documents").select("doc_id", "lang").join(read(spark, d, "labels").select("doc_id", "toxic"), "doc_id", "full").select("doc_id", "toxic", "lang")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_semi(spark, d):
    c, o = read(spark, d, "customer"), read(spark, d, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_anti(spark, d):
    c, o = read(spark, d, "customer"), read(spark, d, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_name < b.n_name")
def join_theta(spark, d):
    n = read(spark, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_name").alias("x")), n.select(F.col("n_nationkey").alias("b"), F.col("n_name").alias("y"))
    return a.join(b, F.col("x") < F.col("y")).select("a", "b")


@query("SELECT a.p_partkey AS a, b.s_suppkey AS b FROM part a JOIN supplier b ON abs(a.p_retailprice - b.s_acctbal) <= 5")
def join_range(spark, d):
    p, s = read(spark, d, "part").select(F.col("p_partkey").alias("a"), F.col("p_retailprice").alias("x")), read(spark, d, "supplier").select(F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("y"))
    return joins.within(p, s, "x", "y", 5.0).select("a", "b")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND a.ts + INTERVAL 30 MINUTE >= b.ts AND b.ts + INTERVAL 30 MINUTE >= a.ts")
def join_interval(spark, d):
    e = read(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("lo")).withColumn("hi", F.col("lo") + 30 * 60 * 1000000)
    return joins.overlapping(e, e, "event_id", "lo", "hi", 3600 * 1000000, ["user_id"]).where("a < b")


@query("SELECT a.event_id, b.event_id AS earlier FROM events a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.event_id > b.event_id WHERE a.event_type = 'click'")
def join_asof(spark, d):
    """The latest earlier purchase of the same user, for every click."""
    e = read(spark, d, "events")
    return joins.as_of(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "user_id", "event_id").select("event_id", F.col("value_before").alias("earlier"))


@query("SELECT a.doc_id AS a, b.doc_id AS b FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id < b.doc_id")
def join_self_pairs(spark, d):
    t = read(spark, d, "documents").select("doc_id", F.md5("text").alias("h"))
    return t.select(F.col("doc_id").alias("a"), "h").join(t.select(F.col("doc_id").alias("b"), "h"), "h").where("a < b").select("a", "b")


@query("SELECT n_nationkey, c_custkey FROM (SELECT n_nationkey, c_custkey, row_number() OVER (PARTITION BY n_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM nation JOIN customer ON c_nationkey = n_nationkey) WHERE r <= 2")
def join_lateral(spark, d):
    """The two richest customers of each nation, by a lateral join."""
    read(spark, d, "nation").createOrReplaceTempView("cg_nation")
    read(spark, d, "customer").createOrReplaceTempView("cg_customer")
    return spark.sql("SELECT n_nationkey, c_custkey FROM cg_nation, LATERAL (SELECT c_custkey FROM cg_customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")


@query("SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS q, min(l_shipdate) AS first, max(l_discount) AS top, min_by(l_orderkey, (l_extendedprice, l_orderkey)) AS cheapest FROM lineitem GROUP BY 1")
def agg_basic(spark, d):
    return read(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"), F.min("l_shipdate").alias("first"), F.max("l_discount").alias("top"), F.min_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("cheapest"))


@query("SELECT l_linestatus, round(avg(l_quantity), 4) AS m, round(stddev_samp(l_quantity), 4) AS s, round(var_pop(l_discount), 6) AS v, round(corr(l_quantity, l_extendedprice), 4) AS c FROM lineitem GROUP BY 1")
def agg_stats(spark, d):
    return read(spark, d, "lineitem").groupBy("l_linestatus").agg(F.round(F.avg("l_quantity"), 4).alias("m"), F.round(F.stddev_samp("l_quantity"), 4).alias("s"), F.round(F.var_pop("l_discount"), 6).alias("v"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("c"))


@query("SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem")
def agg_distinct(spark, d):
    return read(spark, d, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query()
def agg_approx(spark, d):
    return read(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_quantity", [0.5, 0.9]).alias("q"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("orders"))


@query("SELECT p_brand, round(median(p_retailprice), 4) AS mid, round(quantile_cont(p_retailprice, 0.9), 4) AS high FROM part GROUP BY 1")
def agg_median(spark, d):
    return read(spark, d, "part").groupBy("p_brand").agg(F.round(F.median("p_retailprice"), 4).alias("mid"), F.round(F.percentile("p_retailprice", 0.9), 4).alias("high"))


def _grouped(name, sql, how):
    @query(f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {sql}", name)
    def run(spark, d):
        return how(read(spark, d, "lineitem")).agg(F.count("*").alias("n"))


_grouped("agg_cube", "CUBE (l_returnflag, l_linestatus)", lambda x: x.cube("l_returnflag", "l_linestatus"))
_grouped("agg_rollup", "ROLLUP (l_returnflag, l_linestatus)", lambda x: x.rollup("l_returnflag", "l_linestatus"))
_grouped("agg_gsets", "GROUPING SETS ((l_returnflag), (l_linestatus), ())", lambda x: x.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus"))


@query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
def pivot_metrics(spark, d):
    p = read(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count("l_orderkey"))
    return p.select("l_returnflag", F.coalesce("F", F.lit(0)).cast("long").alias("f"), F.coalesce("O", F.lit(0)).cast("long").alias("o"))


@query("SELECT doc_id, 'quality' AS measure, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def unpivot_metrics(spark, d):
    return read(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "measure", "value")


@query("SELECT lang, count(*) FILTER (n_chars > 1000) AS long, bool_and(n_chars > 0) AS filled, bit_or(doc_id) AS bits FROM documents GROUP BY 1")
def agg_conditional(spark, d):
    return read(spark, d, "documents").groupBy("lang").agg(F.count_if(F.col("n_chars") > 1000).alias("long"), F.every(F.col("n_chars") > 0).alias("filled"), F.bit_or("doc_id").alias("bits"))


@query("SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS roles, len(list_distinct(list(role))) AS kinds FROM conversations GROUP BY 1")
def agg_collect(spark, d):
    rows = F.array_sort(F.collect_list(F.struct("turn", "role")))
    return read(spark, d, "conversations").groupBy("conv_id").agg(F.array_join(F.transform(rows, lambda r: r["role"]), ">").alias("roles"), F.size(F.collect_set("role")).cast("long").alias("kinds"))


def by_length():
    return Window.partitionBy("lang").orderBy("n_chars", "doc_id")


@query("SELECT doc_id, row_number() OVER w AS r, rank() OVER (PARTITION BY lang ORDER BY n_chars) AS k, dense_rank() OVER (PARTITION BY lang ORDER BY n_chars) AS dr, ntile(4) OVER w AS q FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars, doc_id)")
def win_rank(spark, d):
    v, w = Window.partitionBy("lang").orderBy("n_chars"), by_length()
    return read(spark, d, "documents").select("doc_id", *[f.cast("long").alias(n) for f, n in ((F.row_number().over(w), "r"), (F.rank().over(v), "k"), (F.dense_rank().over(v), "dr"), (F.ntile(4).over(w), "q"))])


@query("SELECT doc_id, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars)")
def win_dist(spark, d):
    v = Window.partitionBy("lang").orderBy("n_chars")
    return read(spark, d, "documents").select("doc_id", F.round(F.percent_rank().over(v), 6).alias("p"), F.round(F.cume_dist().over(v), 6).alias("c"))


@query("SELECT doc_id, lag(doc_id) OVER w AS before, lead(doc_id, 2) OVER w AS after, first_value(doc_id) OVER w AS f, nth_value(doc_id, 2) OVER w AS second FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars, doc_id)")
def win_offset(spark, d):
    w = by_length()
    return read(spark, d, "documents").select("doc_id", F.lag("doc_id").over(w).alias("before"), F.lead("doc_id", 2).over(w).alias("after"), F.first("doc_id").over(w).alias("f"), F.nth_value("doc_id", 2).over(w).alias("second"))


@query("SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS n, CAST(sum(user_id) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS s FROM events")
def win_rows(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return read(spark, d, "events").select("event_id", F.count("*").over(w.rowsBetween(-2, 0)).alias("n"), F.sum("user_id").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("s"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range(spark, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3600000000, 0)
    return read(spark, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(w).alias("n"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC NULLS LAST, o_orderkey LIMIT 10 OFFSET 5")
def topk_global(spark, d):
    return read(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc_nulls_last("o_totalprice"), "o_orderkey").offset(5).limit(10)


@query("SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def topk_group(spark, d):
    r = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return read(spark, d, "orders").withColumn("r", r).where("r <= 3").select("o_custkey", "o_orderkey")


def _sets(name, op, how):
    @query(f"SELECT c_nationkey AS k FROM customer {op} SELECT s_nationkey FROM supplier", name)
    def run(spark, d):
        return how(read(spark, d, "customer").select(F.col("c_nationkey").alias("k")), read(spark, d, "supplier").select(F.col("s_nationkey").alias("k")))


for _name, _op, _how in (("set_union", "UNION", lambda a, b: a.union(b).distinct()), ("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b)), ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("set_except", "EXCEPT", lambda a, b: a.subtract(b)), ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    _sets(_name, _op, _how)


@query("SELECT p_partkey, upper(p_name) AS u, substr(p_name, 2, 4) AS s, replace(p_name, 'a', '_') AS t, strpos(p_name, 'e') AS i, length(p_name) AS n, md5(p_name) AS h, array_to_string(string_split(p_name, ' '), '-') AS j FROM part")
def str_mix(spark, d):
    n = F.col("p_name")
    return read(spark, d, "part").select("p_partkey", F.upper(n).alias("u"), F.substring(n, 2, 4).alias("s"), F.translate(n, "a", "_").alias("t"), F.instr(n, "e").cast("long").alias("i"), F.length(n).cast("long").alias("n"), F.md5(n).alias("h"), F.array_join(F.split(n, " "), "-").alias("j"))


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b, levenshtein(a.n_name, b.n_name) AS e FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")
def levenshtein_names(spark, d):
    n = read(spark, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_name").alias("x")), n.select(F.col("n_nationkey").alias("b"), F.col("n_name").alias("y"))
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", F.levenshtein("x", "y").cast("long").alias("e"))


@query("SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(year(o_orderdate) AS BIGINT) AS y, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS n, CAST(CAST(o_orderdate AS DATE) + INTERVAL 10 DAY AS DATE) AS later FROM orders")
def date_mix(spark, d):
    x = F.col("o_orderdate").cast("date")
    return read(spark, d, "orders").select("o_orderkey", F.trunc(x, "month").alias("m"), F.year(x).cast("long").alias("y"), F.datediff(x, F.lit("1995-01-01").cast("date")).cast("long").alias("n"), F.date_add(x, 10).alias("later"))


@query("SELECT vec_id, round(ln(1 + vec_id), 6) AS l, round(pow(vec_id, 0.5), 6) AS p, CAST(ceil(vec_id / 7.0) AS BIGINT) AS c, bit_count(vec_id) AS b, CAST(vec_id << 2 AS BIGINT) AS s FROM embeddings")
def math_mix(spark, d):
    v = F.col("vec_id")
    return read(spark, d, "embeddings").select("vec_id", F.round(F.log(1 + v), 6).alias("l"), F.round(F.pow(v, F.lit(0.5)), 6).alias("p"), F.ceil(v / 7.0).cast("long").alias("c"), F.bit_count(v).cast("tinyint").alias("b"), F.shiftleft(v, 2).alias("s"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS up, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top, len(embedding[1:8]) AS head FROM embeddings")
def arr_mix(spark, d):
    e = F.col("embedding")
    return read(spark, d, "embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("up"), F.round(F.array_max(e).cast("double"), 6).alias("top"), F.size(F.slice(e, 1, 8)).cast("long").alias("head"))


@query("SELECT conv_id, CAST(count(*) FILTER (role = 'user') AS BIGINT) AS users, CAST(count(*) FILTER (role <> 'system') AS BIGINT) AS talk FROM conversations GROUP BY 1")
def map_mix(spark, d):
    c = read(spark, d, "conversations").groupBy("conv_id", "role").agg(F.count("*").alias("n")).groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("role", "n"))).alias("m"))
    return c.select("conv_id", F.coalesce(F.try_element_at("m", F.lit("user")), F.lit(0)).cast("long").alias("users"), F.aggregate(F.map_values(F.map_filter("m", lambda k, v: k != "system")), F.lit(0).cast("long"), lambda a, x: a + x).alias("talk"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def json_mix(spark, d):
    return read(spark, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


@query("SELECT doc_id FROM documents WHERE md5(CAST(doc_id AS VARCHAR)) < '1'")
def sample_hash(spark, d):
    return read(spark, d, "documents").where(F.md5(F.col("doc_id").cast("string")) < "1").select("doc_id")


@query("SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, d):
    w = F.window(F.col("ts").cast("timestamp"), "1 day")
    return read(spark, d, "events").groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("day"), "event_type", "n")


@query("SELECT CAST(to_timestamp(s * 21600) AT TIME ZONE 'UTC' AS TIMESTAMP) AS start, count(*) AS n FROM (SELECT unnest([epoch_us(ts) // 1000000 // 21600, epoch_us(ts) // 1000000 // 21600 - 1]) AS s FROM events) GROUP BY 1")
def stream_sliding(spark, d):
    w = F.window(F.col("ts").cast("timestamp"), "12 hours", "6 hours")
    return read(spark, d, "events").groupBy(w).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR > ts THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def stream_session(spark, d):
    w = F.session_window(F.col("ts").cast("timestamp"), "6 hours")
    return read(spark, d, "events").groupBy("user_id", w).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


COS = "round(list_dot_product(list_transform(a.embedding, lambda x: CAST(x AS DOUBLE)), list_transform(b.embedding, lambda x: CAST(x AS DOUBLE))), 5)"
NEXT = f"SELECT a.vec_id, {COS} AS cos FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1"


def neighbours(spark, d):
    e = read(spark, d, "embeddings")
    return e.select("vec_id", "embedding").join(e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("other")), "vec_id")


@query(NEXT)
def udf_cosine(spark, d):
    @F.pandas_udf("double")
    def dot(a: pd.Series, b: pd.Series) -> pd.Series:
        x, y = np.stack(a.to_numpy()).astype(float), np.stack(b.to_numpy()).astype(float)
        return pd.Series((x * y).sum(axis=1))

    return neighbours(spark, d).select("vec_id", F.round(dot("embedding", "other"), 5).alias("cos"))


@query(NEXT)
def sql_surface(spark, d):
    """A SQL function registered on the session, used from SQL."""
    neighbours(spark, d).createOrReplaceTempView("cg_neighbours")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cosine_of_units(x ARRAY<FLOAT>, y ARRAY<FLOAT>) RETURNS DOUBLE RETURN aggregate(zip_with(x, y, (a, b) -> CAST(a AS DOUBLE) * b), CAST(0 AS DOUBLE), (s, v) -> s + v)")
    return spark.sql("SELECT vec_id, round(cosine_of_units(embedding, other), 5) AS cos FROM cg_neighbours")


@query("SELECT label, count(*) AS n, CAST(max(vec_id) AS BIGINT) AS last FROM embeddings GROUP BY 1")
def udaf_group(spark, d):
    """Grouped-aggregate pandas functions."""
    @F.pandas_udf("long")
    def many(v: pd.Series) -> int:
        return len(v)

    @F.pandas_udf("long")
    def last(v: pd.Series) -> int:
        return int(v.max())

    return read(spark, d, "embeddings").groupBy("label").agg(many("vec_id").alias("n"), last("vec_id").alias("last"))


@query("SELECT o_orderkey, CAST(unnest(range(1, 4)) AS INTEGER) AS level, substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 2 * unnest(range(1, 4))) AS prefix FROM orders WHERE o_orderkey % 50 = 0")
def udtf_prefixes(spark, d):
    from pyspark.sql.functions import udtf

    class Prefixes:
        def eval(self, sig: str, step: int):
            for i in range(1, 4):
                yield i, sig[: i * step]

    spark.udtf.register("cg_prefixes", udtf(Prefixes, returnType="level int, prefix string"))
    read(spark, d, "orders").select("o_orderkey", F.md5(F.col("o_orderkey").cast("string")).alias("sig")).createOrReplaceTempView("cg_orders")
    return spark.sql("SELECT o_orderkey, level, prefix FROM cg_orders, LATERAL cg_prefixes(sig, 2)")
