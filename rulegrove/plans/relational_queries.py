"""Registered relational queries: join kinds, sets, grouping, windows, functions; with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scalars import cosine, jaccard
from ..operators.relational import as_of, range_join, salted_join, top_per_group
from ..sources.tables import read_table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str) -> Callable:
    """Registers f(t), where t(name) reads a table, with its SQL."""

    def add(f: Callable) -> Callable:
        QUERIES[f.__name__] = lambda spark, folder: f(lambda name: read_table(spark, folder, name))
        ORACLES[f.__name__] = sql
        return f

    return add


@query("SELECT c_mktsegment, n_name, count(*) AS n, round(sum(c_acctbal), 2) AS bal FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1, 2")
def r_inner_join(t):
    return t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("c_mktsegment", "n_name").agg(F.count("*").alias("n"), F.round(F.sum("c_acctbal"), 2).alias("bal"))


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_orderpriority = '1-URGENT' GROUP BY 1")
def r_left_join(t):
    urgent = t("orders").where("o_orderpriority = '1-URGENT'")
    return t("customer").join(urgent, F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT count(*) AS n, count(x) AS custs, count(u) AS users FROM (SELECT c.c_custkey AS x, e.u FROM (SELECT c_custkey FROM customer WHERE c_acctbal > 0) c FULL JOIN (SELECT DISTINCT user_id AS u FROM events) e ON c.c_custkey = e.u)")
def r_full_join(t):
    """Customers with money and users of events: either side has rows without a partner."""
    c, e = t("customer").where("c_acctbal > 0").select(F.col("c_custkey").alias("x")), t("events").select(F.col("user_id").alias("u")).distinct()
    return c.join(e, F.col("x") == F.col("u"), "full").agg(F.count("*").alias("n"), F.count("x").alias("custs"), F.count("u").alias("users"))


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def r_semi_join(t):
    return t("customer").join(t("orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_returnflag = 'R')")
def r_anti_join(t):
    return t("part").join(t("lineitem").where("l_returnflag = 'R'"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey")


@query("SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_totalprice > 300000")
def r_salted_join(t):
    return salted_join(t("orders").where("o_totalprice > 300000").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), t("customer").select("c_custkey", "c_mktsegment"), "c_custkey").select("o_orderkey", "c_mktsegment")


@query("""SELECT event_id, o_orderkey FROM (SELECT e.event_id, e.user_id, e.ts FROM events e) e
ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) o ON e.user_id = o.o_custkey AND e.ts >= o.o_orderdate""")
def r_as_of_join(t):
    o = t("orders").select(F.col("o_custkey").alias("user_id"), "o_orderdate", "o_orderkey")
    return as_of(t("events").select("event_id", "user_id", "ts"), o, ["user_id"], "ts", "o_orderdate", ["o_orderkey"]).select("event_id", "o_orderkey")


@query("SELECT a.c_custkey AS x, count(*) AS n FROM customer a JOIN (SELECT s_nationkey, s_acctbal - 500 AS lo, s_acctbal + 500 AS hi FROM supplier) b ON a.c_nationkey = b.s_nationkey AND a.c_acctbal BETWEEN lo AND hi GROUP BY 1")
def r_range_join(t):
    s = t("supplier").select(F.col("s_nationkey").alias("c_nationkey"), (F.col("s_acctbal") - 500).alias("lo"), (F.col("s_acctbal") + 500).alias("hi"))
    return range_join(t("customer"), s, ["c_nationkey"], "c_acctbal", "lo", "hi", 1000.0).groupBy(F.col("c_custkey").alias("x")).agg(F.count("*").alias("n"))


@query("SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000")
def r_intersect(t):
    return t("customer").select("c_nationkey").intersect(t("supplier").where("s_acctbal > 5000").select("s_nationkey"))


@query("SELECT l_partkey % 50 AS k FROM lineitem WHERE l_returnflag = 'R' EXCEPT ALL SELECT l_partkey % 50 FROM lineitem WHERE l_returnflag = 'A'")
def r_except_all(t):
    side = lambda f: t("lineitem").where(F.col("l_returnflag") == f).select((F.col("l_partkey") % 50).alias("k"))
    return side("R").exceptAll(side("A"))


@query("SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY k")
def r_union_all(t):
    return t("customer").select(F.col("c_nationkey").alias("k")).unionAll(t("supplier").select("s_nationkey")).groupBy("k").agg(F.count("*").alias("n"))


@query("SELECT c_nationkey, c_mktsegment, count(*) AS n, grouping(c_nationkey)::BIGINT AS g1, grouping(c_mktsegment)::BIGINT AS g2 FROM customer GROUP BY CUBE (c_nationkey, c_mktsegment)")
def r_cube(t):
    return t("customer").cube("c_nationkey", "c_mktsegment").agg(F.count("*").alias("n"), F.grouping("c_nationkey").cast("long").alias("g1"), F.grouping("c_mktsegment").cast("long").alias("g2"))


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def r_rollup(t):
    rows = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def r_grouping_sets(t):
    o = t("orders")
    return o.groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], F.col("o_orderstatus"), F.col("o_orderpriority")).agg(F.count("*").alias("n")).select("o_orderstatus", "o_orderpriority", "n")


@query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'O') AS \"O\", count(*) FILTER (l_linestatus = 'F') AS \"F\" FROM lineitem GROUP BY 1")
def r_pivot(t):
    return t("lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).agg(F.count(F.lit(1))).fillna(0)


@query("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def r_rank_windows(t):
    w, p = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    n = lambda c, a: c.cast("long").alias(a)
    return t("orders").select("o_orderkey", n(F.row_number().over(w), "rn"), n(F.rank().over(p), "rk"), n(F.dense_rank().over(p), "dr"), n(F.ntile(4).over(w), "nt"), F.round(F.percent_rank().over(w), 6).alias("pr"))


@query("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS run3, first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS f, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS nx FROM orders")
def r_frame_windows(t):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t("orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w.rowsBetween(-2, 0)), 2).alias("run3"), F.first("o_orderkey").over(w).alias("f"), F.lead("o_orderkey").over(w).alias("nx"))


@query("SELECT o_custkey, o_orderkey, rk FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rk FROM orders) WHERE rk <= 2")
def r_top_per_group(t):
    return top_per_group(t("orders"), ["o_custkey"], [F.col("o_totalprice").desc(), F.col("o_orderkey")], 2).select("o_custkey", "o_orderkey", F.col("rk").cast("long").alias("rk"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def r_top_k(t):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(25)


@query("SELECT p_partkey FROM part p WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part q WHERE q.p_brand = p.p_brand)")
def r_correlated_subquery(t):
    t("part").createOrReplaceTempView("rg_part")
    return t("part").sparkSession.sql("SELECT p_partkey FROM rg_part p WHERE p_retailprice > (SELECT avg(p_retailprice) FROM rg_part q WHERE q.p_brand = p.p_brand)")


@query("SELECT o_orderpriority, count(*) AS n, count(DISTINCT o_custkey) AS c, round(avg(o_totalprice), 2) AS a, min(o_totalprice) AS lo, max(o_totalprice) AS hi, bool_or(o_orderstatus = 'P') AS p, arg_max(o_orderkey, {'a': o_totalprice, 'b': o_orderkey}) AS best FROM orders GROUP BY 1")
def r_aggregates(t):
    o = t("orders")
    return o.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.count_distinct("o_custkey").alias("c"), F.round(F.avg("o_totalprice"), 2).alias("a"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"), F.bool_or(F.col("o_orderstatus") == "P").alias("p"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best"))


@query("SELECT p_partkey, lower(p_name) AS lo, length(trim(p_brand)) AS n, substr(p_type, 1, 3) AS s, replace(p_brand, '#', '-') AS r, regexp_extract(p_brand, '([0-9]+)', 1) AS d, levenshtein(p_brand, 'Brand#1') AS lv FROM part")
def r_strings(t):
    return t("part").select("p_partkey", F.lower("p_name").alias("lo"), F.length(F.trim("p_brand")).cast("long").alias("n"), F.substring("p_type", 1, 3).alias("s"), F.replace("p_brand", F.lit("#"), F.lit("-")).alias("r"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("d"), F.levenshtein("p_brand", F.lit("Brand#1")).cast("long").alias("lv"))


@query("SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE)) AS d FROM orders GROUP BY 1, 2")
def r_dates(t):
    o = t("orders")
    return o.groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff("o_orderdate", F.lit("1992-01-01").cast("date"))).cast("long").alias("d"))


@query("SELECT p_partkey, round(ln(p_retailprice), 6) AS l, round(sqrt(p_size), 6) AS s, greatest(p_size, 25) AS g, round(CASE WHEN p_size % 5 <> 0 THEN p_retailprice / (p_size % 5) END, 6) AS d FROM part")
def r_maths(t):
    return t("part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("l"), F.round(F.sqrt("p_size"), 6).alias("s"), F.greatest("p_size", F.lit(25)).alias("g"), F.round(F.try_divide("p_retailprice", F.col("p_size") % 5), 6).alias("d"))


@query("SELECT event_type, json_extract_string(props, '$.k')::BIGINT % 10 AS k, count(*) AS n FROM events GROUP BY 1, 2")
def r_json(t):
    e = t("events").withColumn("p", F.from_json("props", "k bigint"))
    return e.groupBy("event_type", (F.col("p.k") % 10).alias("k")).agg(F.count("*").alias("n"))


@query("""WITH c AS (SELECT p, count(*) AS n FROM (SELECT list_sort(list(DISTINCT o_orderpriority)) AS p FROM orders GROUP BY o_custkey) GROUP BY p)
SELECT array_to_string(a.p, ',') AS a, array_to_string(b.p, ',') AS b, a.n AS n_a, b.n AS n_b, round(len(list_intersect(a.p, b.p))::DOUBLE / len(list_distinct(a.p || b.p)), 6) AS j
FROM c a JOIN c b ON array_to_string(a.p, ',') < array_to_string(b.p, ',')""")
def r_array_jaccard(t):
    """Similarity of all customers' sets of priorities: customers with equal sets are one class, and classes are paired (at most 31, as there are five priorities)."""
    sets = t("orders").groupBy("o_custkey").agg(F.array_sort(F.collect_set("o_orderpriority")).alias("p"))
    classes = sets.groupBy("p").agg(F.count("*").alias("n"))
    side = lambda x: classes.select(F.array_join("p", ",").alias(x), F.col("p").alias(f"p_{x}"), F.col("n").alias(f"n_{x}"))
    return side("a").join(F.broadcast(side("b")), F.col("a") < F.col("b")).select("a", "b", "n_a", "n_b", F.round(jaccard(F.col("p_a"), F.col("p_b")), 6).alias("j"))


@query("SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], (SELECT embedding::DOUBLE[] FROM embeddings WHERE vec_id = (SELECT min(vec_id) FROM embeddings))) / (sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[])) * (SELECT sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[])) FROM embeddings WHERE vec_id = (SELECT min(vec_id) FROM embeddings))), 5) AS c FROM embeddings")
def r_cosine(t):
    v = t("embeddings")
    one = v.orderBy("vec_id").limit(1).select(F.col("embedding").alias("q"))
    return v.join(F.broadcast(one)).select("vec_id", F.round(cosine(F.col("embedding"), F.col("q")), 5).alias("c"))


@query("SELECT source, array_to_string(list_sort(list(DISTINCT lang)), ',') AS langs, count(*) AS n FROM documents GROUP BY 1")
def r_collect(t):
    return t("documents").groupBy("source").agg(F.array_join(F.array_sort(F.collect_set("lang")), ",").alias("langs"), F.count("*").alias("n"))
