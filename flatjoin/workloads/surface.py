"""Relational, function and streaming queries around the planner, each with its own SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from flatjoin.functions import planning
from flatjoin.model.query import BgpQuery, RelAtom, Var, parse_bgp
from flatjoin.operators import relational
from flatjoin.operators.execute import BgpEngine, compile_plan, relation_leaf, star_join
from flatjoin.plans.logical import safe_plans
from flatjoin.plans.physical import Estimates, PatternStats
from flatjoin.sources.storage import read_table, shared_dir
from flatjoin.streaming import star

from .triples import TripleView

FOUND: dict[str, tuple] = {}


def query(sql: str | None):
    """Registers a function (spark, table) -> DataFrame with its SQL."""

    def add(f):
        FOUND[f.__name__] = (f, sql)
        return f

    return add


class Tables:
    """Tables of one folder by name."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __call__(self, name: str) -> DataFrame:
        return read_table(self.spark, self.sf_dir, name)


Q3 = BgpQuery(
    (
        RelAtom.of("customer", c_custkey=Var("c"), c_mktsegment="BUILDING"),
        RelAtom.of("orders", o_orderkey=Var("o"), o_custkey=Var("c"), o_orderstatus="F"),
        RelAtom.of("lineitem", l_orderkey=Var("o"), l_suppkey=Var("s"), l_returnflag="R"),
        RelAtom.of("supplier", s_suppkey=Var("s"), s_nationkey=Var("n")),
        RelAtom.of("nation", n_nationkey=Var("n"), n_name=Var("name")),
    ),
    ("c", "o", "name"),
    "relational",
)


@query(
    "SELECT DISTINCT c_custkey AS c, o_orderkey AS o, n_name AS name FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey "
    "JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey WHERE c_mktsegment = 'BUILDING' AND o_orderstatus = 'F' AND l_returnflag = 'R'"
)
def rel_conjunctive(spark, t):
    rows = {"customer": 1500.0, "orders": 5000.0, "lineitem": 20000.0, "supplier": 100.0, "nation": 25.0}
    stats = lambda q: Estimates({i: PatternStats(rows[a.table], rows[a.table], {v: rows[a.table] for v in a.variables}) for i, a in enumerate(q.patterns)})
    return BgpEngine(spark, lambda q: relation_leaf(spark, t, q), stats).answer(Q3)


@query("SELECT l_orderkey AS k, l_quantity * 2 AS q2, l_returnflag FROM lineitem WHERE l_quantity >= 49 AND l_returnflag IN ('A', 'R')")
def rel_project_filter(spark, t):
    return t("lineitem").where((F.col("l_quantity") >= 49) & F.col("l_returnflag").isin("A", "R")).select(F.col("l_orderkey").alias("k"), (F.col("l_quantity") * 2).alias("q2"), "l_returnflag")


@query("SELECT DISTINCT p_brand, p_type FROM part WHERE p_name LIKE '%a%' AND p_brand IS NOT NULL")
def rel_distinct_like(spark, t):
    return t("part").where(F.col("p_name").like("%a%") & F.col("p_brand").isNotNull()).select("p_brand", "p_type").distinct()


@query("SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey")
def rel_inner_broadcast(spark, t):
    # nation and region have a fixed number of rows
    return t("customer").join(F.broadcast(t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")


@query("SELECT o_orderkey, l_linenumber, l_partkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_orderstatus = 'F'")
def rel_sort_merge(spark, t):
    return t("orders").where("o_orderstatus = 'F'").hint("merge").join(t("lineitem"), F.col("l_orderkey") == F.col("o_orderkey")).select("o_orderkey", "l_linenumber", "l_partkey")


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_orderstatus = 'P' GROUP BY c_custkey")
def rel_left_outer(spark, t):
    o = t("orders").where("o_orderstatus = 'P'")
    return t("customer").join(o, F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT doc_id, quality, source FROM labels FULL JOIN (SELECT doc_id AS d, source FROM documents) ON d = doc_id")
def rel_full_outer(spark, t):
    d = t("documents").select(F.col("doc_id").alias("d"), "source")
    return t("labels").join(d, F.col("d") == F.col("doc_id"), "full").select("doc_id", "quality", "source")


@query("SELECT l_orderkey AS k, l_linenumber, c_custkey FROM (SELECT * FROM lineitem WHERE l_quantity > 48) RIGHT JOIN customer ON l_suppkey = c_custkey")
def rel_right_outer(spark, t):
    lines = t("lineitem").where("l_quantity > 48")
    return lines.join(t("customer"), F.col("l_suppkey") == F.col("c_custkey"), "right").select(F.col("l_orderkey").alias("k"), "l_linenumber", "c_custkey")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 3 HOUR")
def rel_interval(spark, t):
    # An equality beside the interval keeps this a keyed join.
    a = t("events").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("began"))
    b = t("events").select("user_id", F.col("event_id").alias("b"), "ts")
    return a.join(b, "user_id").where((F.col("ts") > F.col("began")) & (F.col("ts") <= F.col("began") + F.expr("INTERVAL 3 HOURS"))).select("a", "b")


@query("SELECT n_name, r_name FROM nation JOIN region ON n_nationkey < r_regionkey * 3")
def rel_nested_loop(spark, t):
    # No equality to key on: both tables have a fixed number of rows.
    return t("nation").join(F.broadcast(t("region")), F.col("n_nationkey") < F.col("r_regionkey") * 3).select("n_name", "r_name")


@query("SELECT event_id, ts IS NULL AS undated FROM events WHERE regexp_matches(event_type, '^(cl|pur)') AND props IS NOT NULL AND value IS NOT NULL")
def rel_rlike_nulls(spark, t):
    return t("events").where(F.col("event_type").rlike("^(cl|pur)") & F.col("props").isNotNull() & F.col("value").isNotNull()).select("event_id", F.col("ts").isNull().alias("undated"))


@query("SELECT s_suppkey FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem WHERE l_quantity > 49)")
def rel_left_semi(spark, t):
    return t("supplier").join(t("lineitem").where("l_quantity > 49"), F.col("l_suppkey") == F.col("s_suppkey"), "left_semi").select("s_suppkey")


@query("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 30)")
def rel_left_anti(spark, t):
    return t("orders").join(t("lineitem").where("l_quantity > 30"), F.col("l_orderkey") == F.col("o_orderkey"), "left_anti").select("o_orderkey")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def rel_theta(spark, t):
    a, b = t("nation").alias("a"), t("nation").alias("b")
    return a.join(b, (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_nationkey").alias("a"), F.col("b.n_nationkey").alias("b"))


@query(
    "SELECT p_partkey, lo FROM part JOIN (SELECT r_regionkey * 200 + 900.0 AS lo, r_regionkey * 200 + 1050.0 AS hi FROM region) ON p_retailprice BETWEEN lo AND hi"
)
def rel_range(spark, t):
    lo = t("region").select((F.col("r_regionkey") * 200 + 900.0).alias("lo"), (F.col("r_regionkey") * 200 + 1050.0).alias("hi"))
    return relational.range_join(t("part"), lo, "p_retailprice", "lo", "hi", 100.0).select("p_partkey", "lo")


@query(
    "SELECT o_orderkey, (SELECT max(event_id) FROM events e WHERE e.user_id = o_custkey AND e.ts = (SELECT max(ts) FROM events f WHERE f.user_id = o_custkey AND f.ts <= o_orderdate)) AS event_id FROM orders"
)
def rel_asof(spark, t):
    e = t("events").select(F.col("user_id").alias("o_custkey"), "ts", "event_id")
    return relational.asof_join(t("orders"), e, ["o_custkey"], "o_orderdate", "ts", ["event_id"]).select("o_orderkey", "event_id")


@query("SELECT l_suppkey, count(*) AS n FROM lineitem JOIN supplier ON s_suppkey = l_suppkey GROUP BY l_suppkey")
def rel_salted(spark, t):
    big = t("lineitem").select(F.col("l_suppkey").alias("k"), "l_orderkey", "l_linenumber", "l_partkey")
    return relational.salted_join(big, t("supplier").select(F.col("s_suppkey").alias("k")), ["k"]).groupBy(F.col("k").alias("l_suppkey")).agg(F.count("*").alias("n"))


_STAR = "SELECT a.k, a.na, b.nb, c.nc FROM (SELECT l_suppkey AS k, count(*) AS na FROM lineitem GROUP BY 1) a JOIN (SELECT l_suppkey AS k, count(DISTINCT l_partkey) AS nb FROM lineitem GROUP BY 1) b USING (k) JOIN (SELECT s_suppkey AS k, s_nationkey AS nc FROM supplier) c USING (k)"


@query(_STAR)
def rel_star_shuffle(spark, t):
    line = t("lineitem").select(F.col("l_suppkey").alias("k"), "l_partkey")
    parts = [line.groupBy("k").agg(F.count("*").alias("na")), line.groupBy("k").agg(F.count_distinct("l_partkey").alias("nb")), t("supplier").select(F.col("s_suppkey").alias("k"), F.col("s_nationkey").alias("nc"))]
    return star_join(parts, ["k"], "shuffle").select("k", "na", "nb", "nc")


@query(_STAR + " WHERE c.nc = 3")
def rel_semi_join_reduction(spark, t):
    line = t("lineitem").select(F.col("l_suppkey").alias("k"), "l_partkey")
    chosen = t("supplier").where("s_nationkey = 3").select(F.col("s_suppkey").alias("k"), F.col("s_nationkey").alias("nc"))
    reduced = relational.semi_join_reduce([line, chosen], ["k"], 1)[0]
    parts = [reduced.groupBy("k").agg(F.count("*").alias("na")), reduced.groupBy("k").agg(F.count_distinct("l_partkey").alias("nb")), chosen]
    return star_join(parts, ["k"]).select("k", "na", "nb", "nc")


@query(
    "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS q, min(l_tax) AS lo, max(l_tax) AS hi, round(avg(l_quantity), 6) AS a, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem GROUP BY 1, 2"
)
def agg_basic(spark, t):
    return t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"), F.round(F.avg("l_quantity"), 6).alias("a"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"))


@query("SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1")
def agg_distinct(spark, t):
    return t("orders").groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("customers"))


@query(None)
def agg_approx_distinct(spark, t):
    return t("orders").groupBy("o_orderpriority").agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers"))


@query("SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median FROM lineitem GROUP BY 1")
def agg_percentile(spark, t):
    return t("lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, t):
    return t("lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT n_regionkey, c_mktsegment, count(*) AS n FROM customer JOIN nation ON n_nationkey = c_nationkey GROUP BY ROLLUP (n_regionkey, c_mktsegment)")
def agg_rollup(spark, t):
    return t("customer").join(F.broadcast(t("nation")), F.col("n_nationkey") == F.col("c_nationkey")).rollup("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def agg_grouping_sets(spark, t):
    return t("orders").groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY 1")
def agg_pivot(spark, t):
    return t("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")).select("o_orderpriority", *(F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "FOP"))


@query(
    "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, "
    "lag(o_orderkey) OVER w AS prev, lead(o_orderkey) OVER w AS nxt, sum(o_orderkey) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS s3 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)"
)
def window_functions(spark, t):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    p = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t("orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.lag("o_orderkey").over(w).alias("prev"), F.lead("o_orderkey").over(w).alias("nxt"), F.sum("o_orderkey").over(w.rowsBetween(-2, 0)).alias("s3"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def sort_top_k(spark, t):
    return t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")
def group_top_k(spark, t):
    return relational.top_k(t("orders"), ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 2).select("o_custkey", "o_orderkey")


@query("SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier")
def set_union_all(spark, t):
    return t("customer").select(F.col("c_nationkey").alias("k")).unionByName(t("supplier").select(F.col("s_nationkey").alias("k")))


@query("(SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 45 INTERSECT SELECT p_partkey FROM part WHERE p_size < 20) EXCEPT SELECT l_partkey FROM lineitem WHERE l_tax = 0")
def set_intersect_except(spark, t):
    a = t("lineitem").where("l_quantity > 45").select(F.col("l_partkey").alias("k"))
    b = t("part").where("p_size < 20").select("p_partkey")
    return a.intersect(b).subtract(t("lineitem").where("l_tax = 0").select("l_partkey"))


@query("SELECT l_suppkey AS k FROM lineitem EXCEPT ALL SELECT s_suppkey FROM supplier")
def set_except_all(spark, t):
    return t("lineitem").select(F.col("l_suppkey").alias("k")).exceptAll(t("supplier").select("s_suppkey"))


@query(
    "SELECT p_partkey, upper(p_name) AS u, concat('P', p_partkey) AS iri, substring(p_brand, 1, 3) AS b3, regexp_extract(p_brand, '([0-9]+)', 1) AS num, levenshtein(p_type, 'PROMO') AS lev, len(string_split(p_name, ' ')) AS words FROM part"
)
def fn_string(spark, t):
    return t("part").select("p_partkey", F.upper("p_name").alias("u"), F.concat(F.lit("P"), F.col("p_partkey").cast("string")).alias("iri"), F.substring("p_brand", 1, 3).alias("b3"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("num"), F.levenshtein("p_type", F.lit("PROMO")).alias("lev"), F.size(F.split("p_name", " ")).alias("words"))


@query("SELECT o_orderkey, epoch_us(o_orderdate) AS us, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, epoch_us(date_trunc('month', o_orderdate)::TIMESTAMP) AS mon FROM orders")
def fn_date(spark, t):
    d = F.col("o_orderdate").cast("timestamp_ntz")
    us = lambda x: F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), x)
    return t("orders").select("o_orderkey", us(d).alias("us"), F.year(d).alias("y"), F.month(d).alias("m"), us(F.date_trunc("month", d).cast("timestamp_ntz")).alias("mon"))


@query("SELECT n AS n, bit_count(n)::INT AS bits, (n & 12) AS a, (n | 3) AS o, (n << 2) AS sh, round(ln(n), 9) AS ln, round(power(n, 0.5), 9) AS sq, factorial((n % 15)::INT)::BIGINT AS f FROM (SELECT p_partkey + 1 AS n FROM part)")
def fn_math(spark, t):
    n = F.col("p_partkey") + 1
    return t("part").select(n.alias("n"), F.bit_count(n).alias("bits"), n.bitwiseAND(12).alias("a"), n.bitwiseOR(3).alias("o"), F.shiftleft(n, 2).alias("sh"), F.round(F.log(n.cast("double")), 9).alias("ln"), F.round(F.pow(n, F.lit(0.5)), 9).alias("sq"), F.factorial((n % 15).cast("int")).alias("f"))


@query(
    "SELECT vec_id, round(list_sum([x::DOUBLE * x::DOUBLE for x in embedding]), 4) AS norm2, len([x for x in embedding if x > 0])::INT AS pos, list_contains([1, 2, 3], label) AS low FROM embeddings"
)
def fn_array(spark, t):
    e = F.transform("embedding", lambda x: x.cast("double"))
    return t("embeddings").select("vec_id", F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x), 4).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.array_contains(F.array(*map(F.lit, (1, 2, 3))), F.col("label")).alias("low"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def fn_json(spark, t):
    return t("events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT o_custkey, bit_or(1::BIGINT << (o_orderkey % 20))::BIGINT AS mask FROM orders GROUP BY 1")
def fn_bit_or(spark, t):
    return t("orders").groupBy("o_custkey").agg(F.bit_or(F.expr("shiftleft(1L, cast(o_orderkey % 20 as int))")).alias("mask"))


@query("SELECT c_mktsegment AS segment, c_nationkey AS nation, count(*) AS customers, 'J[c](t1,t2)' AS canon FROM customer GROUP BY 1, 2")
def udf_canonical_plan(spark, t):
    """The plan of each group of customers' own query; a text is planned once."""
    planning.register(spark)
    groups = t("customer").groupBy(F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("nation")).agg(F.count("*").alias("customers"))
    text = F.concat(F.lit("SELECT ?c { ?c type Seg_"), "segment", F.lit(" . ?c basedIn N"), F.col("nation").cast("string"), F.lit(" }"))
    return groups.withColumn("text", text).select("segment", "nation", "customers", F.expr("canonical_plan(text)").alias("canon"))


@query("SELECT c_mktsegment AS segment, count(*) AS customers, steps::INT AS steps, n::BIGINT AS n FROM customer, (VALUES (2, 3)) v(steps, n) GROUP BY 1, 3, 4")
def udtf_bgp_plans(spark, t):
    """Plans by steps of each segment's query: a chain of three has three of two steps."""
    planning.register(spark)
    groups = t("customer").groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("customers"))
    text = F.concat(F.lit("SELECT ?c { ?c type Seg_"), "segment", F.lit(" . ?c basedIn ?n . ?n type Nation }"))
    return spark.sql(
        "SELECT segment, customers, steps, count(*) AS n FROM {groups} g, LATERAL bgp_plans(g.text, 'MSC') p GROUP BY segment, customers, steps",
        groups=groups.withColumn("text", text),
    )


@query("SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 40 INTERSECT ALL SELECT l_partkey FROM lineitem WHERE l_tax < 0.03")
def set_intersect_all(spark, t):
    lines = t("lineitem")
    return lines.where("l_quantity > 40").select(F.col("l_partkey").alias("k")).intersectAll(lines.where("l_tax < 0.03").select("l_partkey"))


@query("SELECT 'S' || s_suppkey AS x FROM supplier WHERE s_nationkey = 3 UNION SELECT 'C' || c_custkey FROM customer WHERE c_nationkey = 4")
def set_union_bgp(spark, t):
    """Union of two patterns' answers."""
    view = TripleView(spark, t.sf_dir)
    both = [parse_bgp(x) for x in ("SELECT ?x { ?x operatesIn N3 }", "SELECT ?x { ?x basedIn N4 }")]
    a, b = (compile_plan(safe_plans(q)[0][0], lambda i, place, q=q: view.leaf(q.patterns[i], place)) for q in both)
    return a.unionByName(b).distinct()


@query("SELECT o_orderkey, m['s'] AS s, m['p'] AS p, len(map_keys(m))::INT AS n, list_sort(list_distinct(list_concat([o_orderstatus, 'x'], ['x', left(o_orderpriority, 1)]))) AS u FROM (SELECT *, MAP {'s': o_orderstatus, 'p': o_orderpriority} AS m FROM orders)")
def fn_map(spark, t):
    m = F.map_from_entries(F.array(F.struct(F.lit("s").alias("k"), F.col("o_orderstatus").alias("v")), F.struct(F.lit("p").alias("k"), F.col("o_orderpriority").alias("v"))))
    u = F.sort_array(F.array_union(F.array(F.col("o_orderstatus"), F.lit("x")), F.array(F.lit("x"), F.substring("o_orderpriority", 1, 1))))
    return t("orders").withColumn("m", m).select("o_orderkey", F.col("m")["s"].alias("s"), F.col("m")["p"].alias("p"), F.size(F.map_keys("m")).alias("n"), u.alias("u"))


@query("SELECT a.vec_id AS a, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def fn_cosine(spark, t):
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    a = t("embeddings").select(F.col("vec_id").alias("a"), F.col("embedding").alias("x"))
    b = t("embeddings").select((F.col("vec_id") - 1).alias("a"), F.col("embedding").alias("y"))
    return a.join(b, "a").select("a", F.round(dot(F.col("x"), F.col("y")) / F.sqrt(dot(F.col("x"), F.col("x")) * dot(F.col("y"), F.col("y"))), 6).alias("cosine"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k, '{\"e\":\"' || event_type || '\"}' AS packed FROM events")
def fn_json_struct(spark, t):
    return t("events").select("event_id", F.from_json("props", "k string")["k"].alias("k"), F.to_json(F.struct(F.col("event_type").alias("e"))).alias("packed"))


@query("SELECT n, k, (factorial(n) / factorial(k) / factorial(n - k))::BIGINT AS choose FROM (SELECT range::INT AS n FROM range(1, 16)), (SELECT range::INT AS k FROM range(0, 16)) WHERE k <= n")
def fn_binomial(spark, t):
    pairs = spark.range(1, 16).select(F.col("id").cast("int").alias("n")).withColumn("k", F.explode(F.sequence(F.lit(0), F.col("n"))))
    steps = F.sequence(F.lit(0), F.col("k") - 1)
    grown = F.aggregate(F.when(F.col("k") > 0, steps).otherwise(F.array().cast("array<int>")), F.lit(1).cast("bigint"), lambda s, i: F.expr("1L") * (s * (F.col("n") - i) / (i + 1)).cast("bigint"))
    return pairs.select("n", "k", grown.alias("choose"))


@query("SELECT size::INT AS size, count(*)::BIGINT AS n FROM (VALUES (1), (2), (2), (2)) v(size) WHERE size = 2 GROUP BY size")
def udtf_cover_table(spark, t):
    planning.register(spark)
    # A chain of three has three minimum covers of two cliques.
    return spark.sql("SELECT size, count(DISTINCT cover_id) AS n FROM clique_cover_table('SELECT ?a { ?a type X . ?a p ?b . ?b type Y }', 'MSC') GROUP BY size")


@query("SELECT 'jobs' AS part, 'M' AS value UNION ALL SELECT 'height', '1' UNION ALL SELECT 'plans', '1' UNION ALL SELECT 'fallback', 'false' UNION ALL SELECT 'truncated', 'false'")
def udtf_explain(spark, t):
    planning.register(spark)
    return spark.sql("SELECT part, value FROM explain_bgp('SELECT ?a { ?a type X . ?a p ?b }', 'MSC') WHERE part IN ('jobs', 'height', 'plans', 'fallback', 'truncated')")


@query("SELECT user_id AS u, count(*) AS n FROM events GROUP BY 1")
def source_csv_json(spark, t):
    rows = t("events").select("event_id", "user_id")
    path = shared_dir(spark, "text")
    rows.where("event_id % 2 = 0").write.option("header", True).csv(f"{path}/csv")
    rows.where("event_id % 2 = 1").write.json(f"{path}/json")
    kinds = "event_id bigint, user_id bigint"
    both = spark.read.schema(kinds).option("header", True).csv(f"{path}/csv").unionByName(spark.read.schema(kinds).json(f"{path}/json"))
    return both.groupBy(F.col("user_id").alias("u")).agg(F.count("*").alias("n"))


@query("SELECT 'N' || n_nationkey AS s, 'inRegion' AS p, 'R' || n_regionkey AS o, 'iri' AS o_kind FROM nation UNION ALL SELECT 'R' || r_regionkey, 'name', r_name, 'lit' FROM region")
def source_ntriples(spark, t):
    from flatjoin.sources import ntriples

    nation = t("nation").select(F.concat(F.lit("N"), F.col("n_nationkey").cast("string")).alias("s"), F.lit("inRegion").alias("p"), F.concat(F.lit("R"), F.col("n_regionkey").cast("string")).alias("o"), F.lit("iri").alias("o_kind"))
    region = t("region").select(F.concat(F.lit("R"), F.col("r_regionkey").cast("string")).alias("s"), F.lit("name").alias("p"), F.col("r_name").alias("o"), F.lit("lit").alias("o_kind"))
    path = shared_dir(spark, "nt")
    ntriples.write_ntriples(nation.unionByName(region), path)
    return ntriples.read_ntriples(spark, path)


_EVENTS = "SELECT 'E' || event_id AS s, 'kind' AS p, event_type AS o FROM events WHERE event_type IS NOT NULL UNION SELECT 'E' || event_id, 'byUser', user_id::VARCHAR FROM events WHERE user_id IS NOT NULL"


#: Windows that the last watermark (ten minutes before the last event) has passed.
_CLOSED = "(SELECT max(ts) - INTERVAL 10 MINUTE FROM events)"


def _stream(spark, sf_dir, late=False):
    path, schema = star.staged_events(spark, sf_dir, late=late)
    return star.event_stream(spark, path, schema)


def streaming_queries() -> dict:
    def triples(spark, sf_dir):
        return star.run_to_table(star.event_triples(_stream(spark, sf_dir)).select("s", "p", "o"), "triples")

    def late(spark, sf_dir):
        return star.run_to_table(star.event_triples(_stream(spark, sf_dir, late=True)).select("s", "p", "o"), "late")

    day = lambda df: df.select(F.date_format("w.start", "yyyy-MM-dd HH").alias("at"), "event_type", "n")

    def windows(spark, sf_dir):
        return day(star.run_to_table(star.windowed_counts(_stream(spark, sf_dir)), "windows"))

    def sliding(spark, sf_dir):
        return day(star.run_to_table(star.windowed_counts(_stream(spark, sf_dir), "1 day", "6 hours"), "sliding"))

    def totals(spark, sf_dir):
        return day(star.run_to_table(star.windowed_counts(_stream(spark, sf_dir)), "totals", "complete"))

    def sessions(spark, sf_dir):
        found = star.run_to_table(star.session_counts(_stream(spark, sf_dir)), "sessions")
        return found.select("user_id", F.unix_micros("w.start").alias("began"), "n")

    def static_star(spark, sf_dir):
        return star.run_to_table(star.stream_static_star(_stream(spark, sf_dir), read_table(spark, sf_dir, "customer")), "static")

    def stream_join(spark, sf_dir, how="inner"):
        a, b = _stream(spark, sf_dir).where("event_type = 'click'"), _stream(spark, sf_dir).where("event_type = 'purchase'")
        return star.run_to_table(star.stream_stream_join(a, b, "2 hours", how).select("a_id", "b_id"), "join")

    def outer(spark, sf_dir):
        return stream_join(spark, sf_dir, "leftOuter")

    def stars(spark, sf_dir):
        found = star.complete_stars(star.event_triples(_stream(spark, sf_dir)), ["kind", "byUser"])
        return star.run_to_table(found, "stars")

    matches = "events WHERE event_type IS NOT NULL AND user_id IS NOT NULL"
    at = "strftime({}, '%Y-%m-%d %H') AS at, event_type, count(*) AS n"
    join = "events b ON a.user_id = b.user_id AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click'"
    kept = "event_id % 10 <> 0 OR epoch_us(ts) >= (SELECT min(epoch_us(ts)) + (max(epoch_us(ts)) - min(epoch_us(ts))) / 4 FROM events)"
    # Two streams have the lesser of their watermarks.
    both = "(SELECT min(m) - INTERVAL 10 MINUTE FROM (SELECT max(ts) AS m FROM events WHERE event_type IN ('click', 'purchase') GROUP BY event_type))"
    return {
        "stream_triples": (triples, _EVENTS),
        "stream_late": (late, f"WITH kept AS (SELECT * FROM events WHERE {kept}) " + _EVENTS.replace("FROM events", "FROM kept")),
        "stream_windows": (windows, f"SELECT {at.format('w')} FROM (SELECT date_trunc('day', ts) AS w, event_type FROM {matches}) GROUP BY w, event_type HAVING w + INTERVAL 1 DAY <= {_CLOSED}"),
        "stream_sliding": (
            sliding,
            f"SELECT {at.format('w')} FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * k AS w, event_type FROM (SELECT * FROM {matches}), range(0, 4) r(k)) GROUP BY w, event_type HAVING w + INTERVAL 1 DAY <= {_CLOSED}",
        ),
        "stream_totals": (totals, f"SELECT {at.format('w')} FROM (SELECT date_trunc('day', ts) AS w, event_type FROM {matches}) GROUP BY w, event_type"),
        "stream_sessions": (
            sessions,
            f"""SELECT user_id, min(epoch_us(ts)) AS began, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events))
GROUP BY user_id, s HAVING max(ts) + INTERVAL 6 HOUR <= {_CLOSED}""",
        ),
        "stream_static_star": (static_star, "SELECT event_id, event_type, c_custkey, c_mktsegment FROM events JOIN customer ON c_custkey = user_id"),
        "stream_stream_join": (stream_join, f"SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN {join}"),
        "stream_outer_join": (
            outer,
            f"SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a LEFT JOIN {join} AND (b.event_id IS NOT NULL OR a.ts + INTERVAL 2 HOUR < {both})",
        ),
        "stream_complete_stars": (stars, f"SELECT 'E' || event_id AS s, 'byUser=' || user_id || ',kind=' || event_type AS arms FROM {matches}"),
    }


def graph_queries(triples_sql: str) -> dict:
    def k_hop(spark, sf_dir):
        view = TripleView(spark, sf_dir)
        return relational.k_hop_store(view.triples(("operatesIn", "inRegion", "name", "basedIn")), 2)

    def degree(spark, sf_dir):
        return relational.degrees(TripleView(spark, sf_dir).triples())

    hop = f"(SELECT s, p, o FROM ({triples_sql}) WHERE p IN ('operatesIn', 'inRegion', 'name', 'basedIn'))"
    return {
        "k_hop_store": (k_hop, f"SELECT s AS root, s, p, o FROM {hop} UNION SELECT a.s, b.s, b.p, b.o FROM {hop} a JOIN {hop} b ON a.o = b.s"),
        "degree": (degree, f"SELECT term, sum(o)::BIGINT AS out_degree, sum(i)::BIGINT AS in_degree FROM (SELECT s AS term, 1 AS o, 0 AS i FROM ({triples_sql}) UNION ALL SELECT o, 0, 1 FROM ({triples_sql})) GROUP BY term"),
    }


def registered(triples_sql: str) -> dict[str, tuple]:
    """name -> (function of (spark, sf_dir), SQL or None)."""
    plain = {k: ((lambda f: lambda spark, sf_dir: f(spark, Tables(spark, sf_dir)))(f), sql) for k, (f, sql) in FOUND.items()}
    return {**plain, **streaming_queries(), **graph_queries(triples_sql)}


__all__ = ["registered", "DataFrame"]
