"""The relational surface around the joins: scans, joins, aggregates, windows, set operations, scalars and user functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from mergewise.functions import partial_values as pv
from mergewise.functions import registered
from mergewise.operators import entity_join as ej
from mergewise.operators import neighborhood_join as nj
from mergewise.operators import relational as rl
from mergewise.queries import query
from mergewise.queries.entity import CUST, ORD, ORD_POSS, R6, _year_status
from mergewise.sources import readers as rd
from mergewise.sources import workloads as wl
from mergewise.sources.shared import fresh_path

T = wl.table
_NATION = "SELECT n_nationkey, n_name, n_regionkey FROM nation"


@query("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_quantity < 5")
def scan_pruned(spark, d):
    """Scan with pushed filters and two columns read."""
    return T(spark, d, "lineitem").where((F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") < 5)).select("l_orderkey", "l_quantity")


def _round_trip(spark, d, kind):
    path = fresh_path(spark, kind)
    n = T(spark, d, "nation")
    schema = "n_nationkey int, n_name string, n_regionkey int"
    if kind == "csv":
        n.write.option("header", True).csv(path)
        return rd.read_csv(spark, path, schema)
    if kind == "json":
        n.write.json(path)
        return rd.read_json(spark, path, schema)
    if kind == "orc":
        n.write.orc(path)
        return rd.read_orc(spark, path, schema)
    n.select(F.concat_ws("|", *n.columns).alias("value")).write.text(path)
    t = rd.read_text(spark, path, r"^(\d+)\|([^|]*)\|(\d+)$", n.columns)
    return t.select(F.col("n_nationkey").cast("int").alias("n_nationkey"), "n_name", F.col("n_regionkey").cast("int").alias("n_regionkey"))


@query(_NATION)
def source_csv(spark, d):
    return _round_trip(spark, d, "csv")


@query(_NATION)
def source_json(spark, d):
    return _round_trip(spark, d, "json")


@query(_NATION)
def source_orc(spark, d):
    return _round_trip(spark, d, "orc")


@query(_NATION)
def source_text(spark, d):
    return _round_trip(spark, d, "text")


@query("SELECT n_regionkey, count(*) AS n FROM nation GROUP BY n_regionkey")
def sink_partitioned(spark, d):
    """Partitioned sink, read back with partition pruning available."""
    path = fresh_path(spark, "partitioned")
    rd.write_parquet(T(spark, d, "nation"), path, ["n_regionkey"])
    return spark.read.parquet(path).groupBy("n_regionkey").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderkey, o_totalprice, CASE WHEN o_totalprice > 300000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band FROM orders WHERE o_orderpriority LIKE '1-%' OR o_orderstatus IN ('P')")
def project_filter_case(spark, d):
    o = T(spark, d, "orders").where(F.col("o_orderpriority").like("1-%") | F.col("o_orderstatus").isin("P"))
    return o.select("o_orderkey", "o_totalprice", F.when(F.col("o_totalprice") > 300000, "high").when(F.col("o_totalprice") > 100000, "mid").otherwise("low").alias("band"))


@query(f"WITH {ORD}, {ORD_POSS} SELECT priority, round(max(poss), 6)::DOUBLE AS poss FROM ans WHERE poss > 0 GROUP BY priority")
def extended_project(spark, d):
    """Projection of uncertain answers; duplicates keep the largest possibility."""
    return rl.extended_project(_year_status(spark, d), ["priority"]).select("priority", R6("poss").alias("poss"))


@query(f"""WITH {CUST}, a AS (SELECT ck AS k, lseg AS v, 0.5 AS p FROM cust UNION ALL SELECT ck, rseg, 0.5 FROM cust), b AS (SELECT c_custkey AS k, c_mktsegment AS v FROM customer),
w AS (SELECT k, v, p * CASE WHEN k IN (SELECT k FROM b) THEN 0.5 ELSE 1 END AS p FROM a UNION ALL SELECT k, v, CASE WHEN k IN (SELECT k FROM a) THEN 0.5 ELSE 1 END FROM b)
SELECT k AS id, v AS value, round(sum(p), 6)::DOUBLE AS prob FROM w GROUP BY k, v""")
def extended_union(spark, d):
    """Union of two integrated relations by key."""
    a = ej.entity_join(*wl.customers(spark, d)).select("key", "seg")
    b = T(spark, d, "customer").select(F.col("c_custkey").alias("key"), pv.pv_of(F.col("c_mktsegment")).alias("seg"))
    return pv.pv_explode(rl.extended_union(a, b, "key", ["seg"]), "seg", ["key"]).select(F.col("key").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def join_semi(spark, d):
    o = T(spark, d, "orders").where("o_totalprice > 400000")
    return T(spark, d, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_anti(spark, d):
    return T(spark, d, "customer").join(T(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def join_left_outer(spark, d):
    return T(spark, d, "customer").join(T(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT s_suppkey, c_custkey FROM supplier FULL JOIN customer ON s_suppkey = c_custkey")
def join_full_outer(spark, d):
    return T(spark, d, "supplier").join(T(spark, d, "customer"), F.col("s_suppkey") == F.col("c_custkey"), "full").select("s_suppkey", "c_custkey")


@query("WITH x AS (SELECT c_custkey AS k, CASE WHEN c_custkey % 5 > 0 THEN c_nationkey END AS n FROM customer) SELECT a.k AS a, b.k AS b FROM x a, x b WHERE a.n IS NOT DISTINCT FROM b.n AND a.k < b.k")
def join_null_safe(spark, d):
    """Self-join of all customers in which unknown equals unknown: every pair once."""
    x = T(spark, d, "customer").select(F.col("c_custkey").alias("k"), F.when(F.col("c_custkey") % 5 > 0, F.col("c_nationkey")).alias("n"))
    # a class of equal values is shared by SPREAD bins: right rows draw one, left rows stand in each; the keys are those that Spark makes of a null-safe equality, so nothing is dealt again
    tasks = ej.tasks_for(spark)
    dealt = lambda side: side.repartition(tasks, F.coalesce("n", F.lit(0)), F.col("n").isNull(), F.col("bin"))
    a, b = dealt(x.withColumn("bin", F.explode(F.array(*map(F.lit, range(nj.SPREAD)))))).alias("a"), dealt(x.withColumn("bin", F.pmod(F.xxhash64("k"), F.lit(nj.SPREAD)).cast("int"))).alias("b")
    return a.join(b.hint("merge"), F.col("a.n").eqNullSafe(F.col("b.n")) & (F.col("a.bin") == F.col("b.bin")) & (F.col("a.k") < F.col("b.k"))).select(F.col("a.k").alias("a"), F.col("b.k").alias("b"))


@query("SELECT o_orderstatus, n_name, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL")
def join_broadcast_chain(spark, d):
    o = T(spark, d, "orders").join(T(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(T(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return o.groupBy("o_orderstatus", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_suppkey, s_name, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL")
def join_salted(spark, d):
    """Join with the hot side spread over salts."""
    li = T(spark, d, "lineitem").select(F.col("l_suppkey").alias("k"), "l_orderkey", "l_linenumber", "l_partkey")
    return rl.salted_join(li, T(spark, d, "supplier").select(F.col("s_suppkey").alias("k"), "s_name"), ["k"], 8).groupBy(F.col("k").alias("l_suppkey"), "s_name").agg(F.count(F.lit(1)).alias("n"))


@query("""SELECT p.event_id AS purchase, p.user_id, (SELECT max(c.ts) FROM events c WHERE c.event_type = 'click' AND c.user_id = p.user_id AND c.ts <= p.ts)::VARCHAR AS click_ts FROM events p WHERE p.event_type = 'purchase'""")
def join_asof(spark, d):
    """Latest click of the user at or before each purchase."""
    e = T(spark, d, "events")
    p = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), "ts")
    c = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_at"), F.col("event_id").alias("click"))
    out = rl.asof_join(p, c, ["user_id"], "ts", "click_at", ["click"])
    shown = F.regexp_replace(F.date_format("click_at", "yyyy-MM-dd HH:mm:ss.SSSSSS"), r"\.?0+$", "")
    return out.select("purchase", "user_id", F.when(F.col("click_at").isNotNull(), shown).alias("click_ts"))


@query("SELECT o_custkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey")
def join_bucketed(spark, d):
    """Both sides bucketed by the key: the join itself needs no shuffle."""
    import uuid

    names = [f"mergewise_{x}_{uuid.uuid4().hex}" for x in ("o", "l")]
    o = rd.write_bucketed(T(spark, d, "orders").select("o_orderkey", "o_custkey"), names[0], fresh_path(spark, names[0]), ["o_orderkey"], 8)
    li = rd.write_bucketed(T(spark, d, "lineitem").select("l_orderkey"), names[1], fresh_path(spark, names[1]), ["l_orderkey"], 8)
    out = o.join(li, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))
    for n in names:
        spark.sql(f"DROP TABLE {n}")
    return out


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2)::DOUBLE AS qty, round(avg(l_discount), 6)::DOUBLE AS disc, count(DISTINCT l_suppkey) AS suppliers, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi FROM lineitem GROUP BY ALL")
def agg_basic(spark, d):
    return T(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), R6(F.avg("l_discount")).alias("disc"), F.countDistinct("l_suppkey").alias("suppliers"), F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi"),
    )


@query(f"WITH {CUST} SELECT lseg, lnat, grouping(lseg)::INTEGER AS gs, grouping(lnat)::INTEGER AS gn, count(*) FILTER (WHERE lseg <> rseg) AS conflicts, count(*) AS n FROM cust GROUP BY CUBE (lseg, lnat)")
def agg_cube(spark, d):
    """Conflicts by segment, nation and all combinations."""
    m = ej.match(*wl.customers(spark, d)).select(F.col("l_seg").alias("lseg"), F.col("r_seg").alias("rseg"), F.col("l_nat").alias("lnat"))
    return m.cube("lseg", "lnat").agg(F.grouping("lseg").cast("int").alias("gs"), F.grouping("lnat").cast("int").alias("gn"), F.count_if(F.col("lseg") != F.col("rseg")).alias("conflicts"), F.count(F.lit(1)).alias("n"))


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(spark, d):
    c = T(spark, d, "customer").join(T(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(T(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
def agg_grouping_sets(spark, d):
    c = T(spark, d, "customer")
    return c.groupingSets([["c_mktsegment"], ["c_nationkey"], []], "c_mktsegment", "c_nationkey").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o, count(*) FILTER (WHERE o_orderstatus = 'P') AS p FROM orders GROUP BY o_orderpriority")
def agg_pivot(spark, d):
    p = T(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count()
    return p.select("o_orderpriority", *(F.coalesce(F.col(x), F.lit(0)).alias(x.lower()) for x in "FOP"))


@query("SELECT c_mktsegment, quantile_cont(c_acctbal, 0.5) AS median FROM customer GROUP BY c_mktsegment")
def agg_percentile(spark, d):
    return T(spark, d, "customer").groupBy("c_mktsegment").agg(F.percentile("c_acctbal", 0.5).alias("median"))


@query("""SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS nt, lag(o_totalprice) OVER w AS prev, lead(o_totalprice) OVER w AS next,
  round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2)::DOUBLE AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)""")
def window_functions(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return T(spark, d, "orders").select(
        "o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("nt"), F.lag("o_totalprice").over(w).alias("prev"), F.lead("o_totalprice").over(w).alias("next"),
        F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)), 2).alias("running"),
    )


@query("SELECT c_custkey, count(*) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS near FROM customer")
def window_range(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal").rangeBetween(-100, 100)
    return T(spark, d, "customer").select("c_custkey", F.count(F.lit(1)).over(w).alias("near"))


@query("SELECT sk, ck, gap FROM (SELECT s_suppkey AS sk, c_custkey AS ck, round(abs(s_acctbal - c_acctbal), 2)::DOUBLE AS gap, row_number() OVER (PARTITION BY s_suppkey ORDER BY abs(s_acctbal - c_acctbal), c_custkey) AS rn FROM supplier, customer WHERE s_nationkey = c_nationkey AND abs(s_acctbal - c_acctbal) <= 50) WHERE rn = 1")
def window_best_match(spark, d):
    """One best partner for each entity."""
    m = ej.match(*wl.suppliers_customers(spark, d)).select(F.col("l_key").alias("sk"), F.col("r_key").alias("ck"), F.abs(F.col("l_bal") - F.col("r_bal")).alias("gap"))
    return rl.latest(m, ["sk"], ["gap", "ck"]).select("sk", "ck", F.round("gap", 2).alias("gap"))


@query("SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 25")
def sort_top_k(spark, d):
    return T(spark, d, "customer").orderBy(F.desc("c_acctbal"), "c_custkey").limit(25).select("c_custkey", "c_acctbal")


@query("(SELECT c_nationkey AS n FROM customer INTERSECT SELECT s_nationkey FROM supplier) EXCEPT SELECT 3")
def set_operations(spark, d):
    return T(spark, d, "customer").select(F.col("c_nationkey").alias("n")).intersect(T(spark, d, "supplier").select("s_nationkey")).exceptAll(spark.createDataFrame([(3,)], "n int"))


@query("SELECT s_nationkey AS n FROM supplier UNION ALL SELECT c_nationkey FROM customer")
def set_union_all(spark, d):
    return T(spark, d, "supplier").select(F.col("s_nationkey").alias("n")).unionByName(T(spark, d, "customer").select(F.col("c_nationkey").alias("n")))


@query("""SELECT p_partkey, upper(p_name) AS up, split_part(p_name, ' ', 1) AS adj, substr(p_brand, 7) AS brand_no, lpad(CAST(p_size AS VARCHAR), 4, '0') AS padded, concat_ws('/', p_type, p_brand) AS both_, CAST(levenshtein(p_name, 'red ring') AS INTEGER) AS lev, regexp_extract(p_brand, '([0-9]+)', 1) AS digits FROM part""")
def scalar_strings(spark, d):
    return T(spark, d, "part").select(
        "p_partkey", F.upper("p_name").alias("up"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("adj"), F.substring("p_brand", 7, 10).alias("brand_no"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"),
        F.concat_ws("/", "p_type", "p_brand").alias("both_"), F.levenshtein("p_name", F.lit("red ring")).alias("lev"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"),
    )


@query("SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS INTEGER) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month_start FROM orders")
def scalar_dates(spark, d):
    o = F.col("o_orderdate")
    return T(spark, d, "orders").select("o_orderkey", F.year(o).alias("y"), F.month(o).alias("m"), F.datediff(o, F.lit("1995-01-01").cast("date")).alias("days"), F.date_format(F.date_trunc("month", o), "yyyy-MM-dd").alias("month_start"))


@query("SELECT c_custkey, abs(c_acctbal) AS a, CAST(floor(c_acctbal / 50) AS BIGINT) AS bin, greatest(c_acctbal, 0.0) AS pos, least(c_acctbal, 100.0) AS low, round(sqrt(abs(c_acctbal)), 4)::DOUBLE AS root FROM customer")
def scalar_math(spark, d):
    b = F.col("c_acctbal")
    return T(spark, d, "customer").select("c_custkey", F.abs(b).alias("a"), F.floor(b / 50).alias("bin"), F.greatest(b, F.lit(0.0)).alias("pos"), F.least(b, F.lit(100.0)).alias("low"), F.round(F.sqrt(F.abs(b)), 4).alias("root"))


@query("SELECT p_type, array_to_string(list_sort(list(DISTINCT p_brand)), ',') AS brands, CAST(count(DISTINCT p_brand) AS INTEGER) AS n FROM part GROUP BY p_type")
def scalar_arrays(spark, d):
    g = T(spark, d, "part").groupBy("p_type").agg(F.array_sort(F.collect_set("p_brand")).alias("b"))
    return g.select("p_type", F.array_join("b", ",").alias("brands"), F.size("b").alias("n"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def scalar_json(spark, d):
    return T(spark, d, "events").select("event_id", F.from_json("props", "k int").getField("k").alias("k"))


@query(f"WITH {CUST}, v AS (SELECT ck, lseg AS v FROM cust UNION ALL SELECT ck, rseg FROM cust) SELECT ck AS id, v AS value, round(count(*) / 2.0, 6)::DOUBLE AS prob FROM v GROUP BY ck, v")
def udtf_expand(spark, d):
    """Candidates listed by a table function from SQL."""
    registered.register(spark)
    ej.entity_join(*wl.customers(spark, d)).select("key", "seg").createOrReplaceTempView("integrated_customers")
    return spark.sql("SELECT key AS id, e.value, round(e.prob, 6) AS prob FROM integrated_customers, LATERAL expand_partial_value(seg.atoms, seg.rest) e")


@query("SELECT r_name AS node, n_name AS leaf, CAST(count(*) OVER (PARTITION BY r_name) AS INTEGER) AS n_leaves FROM nation JOIN region ON n_regionkey = r_regionkey")
def udtf_hierarchy(spark, d):
    """Closure of a hierarchy by a table function."""
    registered.register(spark)
    n = T(spark, d, "nation").join(T(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    n.agg(F.collect_list(F.struct(F.col("n_name").alias("child"), F.col("r_name").alias("parent"))).alias("edges")).createOrReplaceTempView("hierarchy_edges")
    return spark.sql("SELECT c.* FROM hierarchy_edges, LATERAL hierarchy_closure(edges) c")


@query("WITH c AS (SELECT c_nationkey AS n, c_mktsegment AS s, count(*) AS k FROM customer GROUP BY ALL) SELECT n, (SELECT min(s) FROM c x WHERE x.n = c.n AND k = (SELECT max(k) FROM c y WHERE y.n = c.n)) AS segment FROM c GROUP BY n")
def udaf_majority(spark, d):
    """Aggregate function over sources: the most frequent value."""
    return T(spark, d, "customer").groupBy(F.col("c_nationkey").alias("n")).agg(registered.majority("c_mktsegment").alias("segment"))


@query("SELECT p_partkey AS id, round(CASE WHEN p_name = 'red ring' THEN 1.0 WHEN substr(p_name, 1, 7) = 'red rin' THEN 7 / greatest(length(p_name), 8) WHEN substr(p_name, 1, 5) = 'red r' THEN 5 / greatest(length(p_name), 8) WHEN substr(p_name, 1, 4) = 'red ' THEN 4 / greatest(length(p_name), 8) WHEN substr(p_name, 1, 1) = 'r' THEN 1 / greatest(length(p_name), 8) ELSE 0 END, 6)::DOUBLE AS sim FROM part")
def udf_similarity(spark, d):
    """A user's similarity as a vectorised function."""
    return T(spark, d, "part").select(F.col("p_partkey").alias("id"), R6(registered.shared_prefix("p_name", F.lit("red ring"))).alias("sim"))
