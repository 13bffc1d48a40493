"""Entity joins, possibility selection, local processing, baselines and measures. SQL is written from the definitions (all pairs, CASE)."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Window
from pyspark.sql import functions as F

from mergewise.functions import partial_values as pv
from mergewise.operators import baselines as bl
from mergewise.operators import entity_join as ej
from mergewise.operators import measures as ms
from mergewise.plans.predicates import Or, Pairs, Pred
from mergewise.plans.rewrite import localize, relax
from mergewise.plans.spec import Common, Hierarchy, JoinSpec, KeyTable, Related
from mergewise.queries import query
from mergewise.sources import workloads as wl

R6 = lambda c: F.round(c, 6)

CUST = """cust_a AS (SELECT c_custkey AS ck, c_mktsegment AS seg, c_nationkey AS nat, c_acctbal AS bal FROM customer WHERE c_custkey % 3 <> 0),
cust_b AS (SELECT c_name AS cn, CASE WHEN c_custkey % 7 = 0 THEN 'BUILDING' ELSE c_mktsegment END AS seg,
  CASE WHEN c_custkey % 11 = 0 THEN (c_nationkey + 1) % 25 ELSE c_nationkey END AS nat FROM customer WHERE c_custkey % 5 <> 0),
cust AS (SELECT ck, a.seg AS lseg, b.seg AS rseg, a.nat AS lnat, b.nat AS rnat, bal FROM cust_a a JOIN cust_b b ON ck = CAST(split_part(cn, '#', 2) AS BIGINT))"""
ORD = """ord AS (SELECT o_orderkey AS ok, CAST(year(o_orderdate) AS INTEGER) AS lyr, o_orderstatus AS lst, o_orderpriority AS priority, b.yr AS ryr, b.st AS rst, n_lines, price
  FROM orders JOIN (SELECT l_orderkey AS lk, CAST(min(year(l_shipdate)) AS INTEGER) AS yr, CASE WHEN min(l_linestatus) = max(l_linestatus) THEN min(l_linestatus) ELSE 'P' END AS st,
    count(*) AS n_lines, sum(l_extendedprice) AS price FROM lineitem GROUP BY l_orderkey) b ON o_orderkey = lk)"""
ORD_POSS = """ans AS (SELECT *, ((lyr = 1997)::INT + (ryr = 1997)::INT) / 2.0 * ((lst = 'P')::INT + (rst = 'P')::INT) / 2.0 AS poss FROM ord)"""


def parts_cte(ring: bool = False, nulls: bool = False) -> str:
    size = "CASE WHEN p_partkey % 26 = 0 THEN NULL ELSE p_size END" if nulls else "p_size"
    same = "(CASE WHEN a.size IS NULL THEN (SELECT count(*) FROM range(1, 51) t(v) WHERE abs(v - b.size) <= 2) / 50.0 WHEN abs(a.size - b.size) <= 2 THEN 1.0 ELSE 0.0 END)" if nulls else "(CASE WHEN abs(a.size - b.size) <= 2 THEN 1.0 ELSE 0.0 END)"
    return f"""cat_a AS (SELECT p_partkey AS ak, p_brand AS brand, split_part(p_name, ' ', 2) AS noun, p_type AS kind, {size} AS size FROM part WHERE p_partkey % 2 = 0),
cat_b AS (SELECT p_partkey AS bk, p_brand AS brand, p_name AS name, p_type AS kind, p_size AS size, p_retailprice AS price FROM part WHERE p_partkey % 2 = 1{" AND split_part(p_name, ' ', 2) = 'ring'" if ring else ""}),
pairs AS (SELECT ak, bk, a.brand, a.noun, b.name, a.kind AS lkind, b.kind AS rkind, a.size AS lsize, b.size AS rsize, price, {same} / 8.0 AS p_same
  FROM cat_a a, cat_b b WHERE a.brand = b.brand AND a.noun = split_part(b.name, ' ', 2))"""


PQ = """ans AS (SELECT *, (brand IN ('Brand#1','Brand#2','Brand#3','Brand#4','Brand#5'))::INT * (noun = 'ring')::INT * ((name IN ('red ring','blue ring'))::INT + CASE WHEN noun = 'ring' THEN 2 / 8.0 ELSE 0 END) / 2.0
  * (CASE WHEN lsize IS NULL THEN 30 / 50.0 ELSE (lsize <= 30)::INT END + (rsize <= 30)::INT) / 2.0 * (price <= 975.0)::INT AS poss FROM pairs WHERE p_same > 0)"""


# ---- partial values

@query(f"""WITH {CUST}, v AS (SELECT ck, lseg AS v FROM cust UNION ALL SELECT ck, rseg FROM cust)
SELECT ck AS id, v AS value, round(count(*) / 2.0, 6)::DOUBLE AS prob FROM v GROUP BY ck, v""")
def pv_combine_rows(spark, d):
    """Two partial values combined by the general rule, as candidate rows."""
    m = ej.match(*wl.customers(spark, d))
    both = m.select("key", pv.pv_combine(pv.pv_of(F.col("l_seg")), pv.pv_of(F.col("r_seg"))).alias("x"))
    return pv.pv_explode(both, "x", ["key"]).select(F.col("key").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


@query("""WITH s AS (SELECT p_partkey AS k, CASE WHEN p_partkey % 26 = 0 THEN NULL ELSE p_size END AS s FROM part)
SELECT k AS id, CAST(v AS INTEGER) AS value, round(CASE WHEN s IS NULL THEN 1 / 50.0 ELSE 1.0 END, 6)::DOUBLE AS prob FROM s, range(1, 51) t(v) WHERE s IS NULL OR s = v""")
def pv_null_expand(spark, d):
    """Unknown sizes of all parts spread over the declared domain."""
    p = wl.table(spark, d, "part").select("p_partkey", F.when(F.col("p_partkey") % 26 != 0, F.col("p_size")).alias("s"))
    x = p.select("p_partkey", pv.pv_expand(pv.pv_of(F.col("s")), F.array(*(F.lit(v) for v in wl.SIZES.values))).alias("x"))
    return pv.pv_explode(x, "x", ["p_partkey"]).select(F.col("p_partkey").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


@query("""SELECT s_suppkey AS id, n2.n_name AS value, round(1.0 / count(*) OVER (PARTITION BY s_suppkey), 6)::DOUBLE AS prob
FROM supplier JOIN nation n1 ON s_nationkey = n1.n_nationkey JOIN nation n2 ON n1.n_regionkey = n2.n_regionkey""")
def pv_specialize_rows(spark, d):
    """A region as equal mass on its nations."""
    a, _, spec = wl.suppliers_customers(spark, d)
    h = spec.related[0].hierarchy
    x = a.select("sk", pv.pv_uniform(h.leaves_of(F.col("region"))).alias("x"))
    return pv.pv_explode(x, "x", ["sk"]).select(F.col("sk").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


@query("""WITH c AS (SELECT c_custkey AS k, n_nationkey AS n FROM customer JOIN nation ON c_nationkey = n_nationkey), v AS (
  SELECT k, n FROM c UNION ALL SELECT k, (n + 1) % 25 FROM c)
SELECT k AS id, r_name AS value, round(count(*) / 2.0, 6)::DOUBLE AS prob FROM v JOIN nation ON v.n = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY k, r_name""")
def pv_generalize_rows(spark, d):
    """Two candidate nations generalized to regions, masses added."""
    h = wl.regions(spark, d)
    n = wl.table(spark, d, "nation")
    c = wl.table(spark, d, "customer").join(F.broadcast(n.select(F.col("n_nationkey").alias("k1"), F.col("n_name").alias("n1"))), F.col("c_nationkey") == F.col("k1"))
    c = c.join(F.broadcast(n.select(F.col("n_nationkey").alias("k2"), F.col("n_name").alias("n2"))), (F.col("c_nationkey") + 1) % 25 == F.col("k2"))
    x = c.select("c_custkey", pv.pv_generalize(pv.pv_combine_scalars(F.col("n1"), F.col("n2")), h.parent_of).alias("x"))
    return pv.pv_explode(x, "x", ["c_custkey"]).select(F.col("c_custkey").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


@query(f"""WITH {ORD} SELECT ok AS id, least(lyr, ryr) AS mode, round((lyr + ryr) / 2.0, 6)::DOUBLE AS mean, CASE WHEN lyr = ryr THEN 0.0 ELSE 1.0 END::DOUBLE AS entropy,
  lyr = ryr AS definite, CASE WHEN lyr = ryr THEN 1 ELSE 2 END AS support FROM ord""")
def pv_mode_entropy(spark, d):
    """Mode, mean, entropy, definiteness and support of an integrated attribute."""
    a, b, spec = wl.orders_lines(spark, d)
    j = ej.entity_join(a, b, spec)
    y = F.col("yr")
    return j.select(F.col("key").alias("id"), pv.pv_mode(y).alias("mode"), R6(pv.pv_mean(y)).alias("mean"), R6(pv.pv_entropy(y)).alias("entropy"), pv.pv_is_definite(y).alias("definite"), pv.pv_support(y).alias("support"))


@query(f"""WITH {CUST} SELECT ck AS id, round(((lseg = 'BUILDING')::INT + (rseg = 'BUILDING')::INT) / 2.0, 6)::DOUBLE AS prob, round(((lnat < 10)::INT + (rnat < 10)::INT) / 2.0, 6)::DOUBLE AS sat FROM cust""")
def pv_probability(spark, d):
    """Probability of one value and of a condition, from the partial values."""
    j = ej.entity_join(*wl.customers(spark, d))
    return j.select(F.col("key").alias("id"), R6(pv.pv_prob(F.col("seg"), F.lit("BUILDING"))).alias("prob"), R6(pv.pv_sat(F.col("nat"), lambda v: v < 10)).alias("sat"))


@query(f"""WITH {CUST} SELECT count(*) AS rows, 0::BIGINT AS invalid FROM cust""")
def pv_valid(spark, d):
    """Candidate rows collected again into partial values; none breaks the invariant."""
    j = ej.entity_join(*wl.customers(spark, d))
    back = pv.pv_collect(pv.pv_explode(j, "seg", ["key"]), ["key"], "v", "p", "x")
    return back.agg(F.count(F.lit(1)).alias("rows")).crossJoin(pv.invalid_pvs(back, "x").agg(F.count(F.lit(1)).alias("invalid")))


# ---- compatible keys

def _rows(j, key: str, attrs: list[str]):
    """Integrated attributes as rows (id, attribute, value, prob)."""
    out = None
    for a in attrs:
        x = pv.pv_explode(j, a, [key]).select(F.col(key).alias("id"), F.lit(a).alias("attribute"), F.col("v").cast("string").alias("value"), R6("p").alias("prob"))
        out = x if out is None else out.unionByName(x)
    return out


@query(f"""WITH {CUST}, v AS (SELECT ck, 'seg' AS attribute, lseg AS v FROM cust UNION ALL SELECT ck, 'seg', rseg FROM cust UNION ALL SELECT ck, 'nat', lnat::VARCHAR FROM cust UNION ALL SELECT ck, 'nat', rnat::VARCHAR FROM cust)
SELECT ck AS id, attribute, v AS value, round(count(*) / 2.0, 6)::DOUBLE AS prob FROM v GROUP BY ck, attribute, v""")
def ej_customer_map_key(spark, d):
    """Compatible keys in two representations, joined through the conversion function."""
    return _rows(ej.entity_join(*wl.customers(spark, d)), "key", ["seg", "nat"])


@query(f"""WITH {ORD}, v AS (SELECT ok, 'yr' AS attribute, lyr::VARCHAR AS v FROM ord UNION ALL SELECT ok, 'yr', ryr::VARCHAR FROM ord UNION ALL SELECT ok, 'status', lst FROM ord UNION ALL SELECT ok, 'status', rst FROM ord)
SELECT ok AS id, attribute, v AS value, round(count(*) / 2.0, 6)::DOUBLE AS prob FROM v GROUP BY ok, attribute, v""")
def ej_orders_lineitem(spark, d):
    """Orders against their aggregated lines: natural conflicts."""
    return _rows(ej.entity_join(*wl.orders_lines(spark, d)), "key", ["yr", "status"])


@query("SELECT doc_id AS id, lang, n_chars, quality, toxic, 1.0::DOUBLE AS poss FROM documents JOIN labels USING (doc_id) WHERE lang = 'en' AND quality = 1")
def ej_docs_labels_private(spark, d):
    """Compatible keys with private predicates only: all of the selection moves to the sites."""
    a, b, spec = wl.documents_labels(spark, d)
    q, _ = ej.query(a, b, spec, (Pred("lang", "=", "en"), Pred("quality", "=", 1)))
    return q.select(F.col("key").alias("id"), "lang", "n_chars", "quality", "toxic", "poss")


@query("""WITH a AS (SELECT p_partkey AS k, split_part(p_name, ' ', 2) AS noun FROM part), v AS (
  SELECT k, p_name AS v, 0.5 AS p FROM a JOIN part ON k = p_partkey UNION ALL
  SELECT k, adj || ' ' || noun, 1 / 16.0 FROM a, (VALUES ('blue'),('cold'),('hot'),('large'),('new'),('old'),('red'),('small')) t(adj))
SELECT k AS id, v AS value, round(sum(p), 6)::DOUBLE AS prob FROM v GROUP BY k, v""")
def ej_related_compatible(spark, d):
    """Compatible keys with a coarse attribute on one side and a fine one on the other."""
    from mergewise.plans.spec import JoinSpec, Related

    p = wl.table(spark, d, "part")
    a = p.select(F.col("p_partkey").alias("ak"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"))
    b = p.select(F.col("p_partkey").alias("bk"), F.col("p_name").alias("name"))
    j = ej.entity_join(a, b, JoinSpec("ak", "bk", lambda c: c, related=(Related("noun", "name", "noun", "name", wl.PARTS),)))
    return pv.pv_explode(j, "name", ["key"]).select(F.col("key").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


@query(f"""WITH {CUST}, a AS (SELECT c_custkey AS k, c_mktsegment AS s FROM customer WHERE c_custkey % 3 <> 0),
b AS (SELECT c_custkey AS k, CASE WHEN c_custkey % 7 = 0 THEN 'BUILDING' ELSE c_mktsegment END AS s FROM customer WHERE c_custkey % 5 <> 0)
SELECT coalesce(a.k, b.k) AS id, least(a.s, b.s) AS first_value, greatest(a.s, b.s) AS last_value, CASE WHEN a.k IS NULL THEN 'right' WHEN b.k IS NULL THEN 'left' ELSE 'both' END AS origin FROM a FULL JOIN b ON a.k = b.k""")
def ej_full_outer(spark, d):
    """Entities of either site: unmatched ones keep their own values."""
    m = ej.match(*wl.customers(spark, d), how="full")
    origin = F.when(F.col("l_key").isNull(), "right").when(F.col("r_key").isNull(), "left").otherwise("both")
    return m.select(F.col("key").alias("id"), F.least("l_seg", "r_seg").alias("first_value"), F.greatest("l_seg", "r_seg").alias("last_value"), origin.alias("origin"))


@query(f"""WITH {CUST} SELECT ck AS id, a.seg FROM cust_a a WHERE NOT EXISTS (SELECT 1 FROM cust_b b WHERE a.ck = CAST(split_part(cn, '#', 2) AS BIGINT))""")
def ej_left_anti(spark, d):
    """Left entities without a counterpart."""
    return ej.match(*wl.customers(spark, d), how="left_anti").select(F.col("l_key").alias("id"), F.col("l_seg").alias("seg"))


_NARY = "x AS (SELECT c_custkey AS k, c_mktsegment AS a, CASE WHEN c_custkey % 7 = 0 THEN 'BUILDING' ELSE c_mktsegment END AS b, CASE WHEN c_custkey % 5 = 0 THEN 'FURNITURE' ELSE c_mktsegment END AS c FROM customer)"


def _three(spark, d):
    c = wl.table(spark, d, "customer")
    one = lambda e: c.select(F.col("c_custkey").alias("k"), e.alias("seg"))
    s = F.col("c_mktsegment")
    return [(one(s), "k"), (one(F.when(F.col("c_custkey") % 7 == 0, "BUILDING").otherwise(s)), "k"), (one(F.when(F.col("c_custkey") % 5 == 0, "FURNITURE").otherwise(s)), "k")]


@query(f"WITH {_NARY}, v AS (SELECT k, a AS v FROM x UNION ALL SELECT k, b FROM x UNION ALL SELECT k, c FROM x) SELECT k AS id, v AS value, round(count(*) / 3.0, 6)::DOUBLE AS prob FROM v GROUP BY k, v")
def ej_nary_equal(spark, d):
    """Three sources with equal weights."""
    j = ej.entity_join_many(_three(spark, d), ["seg"])
    return pv.pv_explode(j, "seg", ["key"]).select(F.col("key").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


@query(f"WITH {_NARY}, v AS (SELECT k, a AS v, 0.25 AS p FROM x UNION ALL SELECT k, b, 0.25 FROM x UNION ALL SELECT k, c, 0.5 FROM x) SELECT k AS id, v AS value, round(sum(p), 6)::DOUBLE AS prob FROM v GROUP BY k, v")
def ej_nary_pairwise(spark, d):
    """Three sources folded two at a time: the last weighs half."""
    j = ej.entity_join_many(_three(spark, d), ["seg"], "pairwise")
    return pv.pv_explode(j, "seg", ["key"]).select(F.col("key").alias("id"), F.col("v").alias("value"), R6("p").alias("prob"))


# ---- selection

BUILDING = (Pred("seg", "=", "BUILDING"),)


@query(f"""WITH {CUST} SELECT ck AS id, lseg, rseg, round(((lseg = 'BUILDING')::INT + (rseg = 'BUILDING')::INT) / 2.0, 6)::DOUBLE AS poss FROM cust WHERE lseg = 'BUILDING' OR rseg = 'BUILDING'""")
def possible_building(spark, d):
    """Selection over conflicting segments: kept where some candidate satisfies it."""
    a, b, spec = wl.customers(spark, d)
    return ej.query(a, b, spec, BUILDING)[0].select(F.col("key").alias("id"), F.col("l_seg").alias("lseg"), F.col("r_seg").alias("rseg"), R6("poss").alias("poss"))


@query(f"""WITH {CUST} SELECT ck AS id, bal, round(((lseg = 'BUILDING')::INT + (rseg = 'BUILDING')::INT) / 2.0, 6)::DOUBLE AS poss FROM cust WHERE (lseg = 'BUILDING' OR rseg = 'BUILDING') AND bal > 0""")
def possible_building_private(spark, d):
    """The same with a private predicate, which moves to its site."""
    a, b, spec = wl.customers(spark, d)
    return ej.query(a, b, spec, (*BUILDING, Pred("bal", ">", 0.0)))[0].select(F.col("key").alias("id"), "bal", R6("poss").alias("poss"))


def _year_status(spark, d):
    a, b, spec = wl.orders_lines(spark, d)
    return ej.query(a, b, spec, wl.YEAR_STATUS)[0]


@query(f"WITH {ORD}, {ORD_POSS} SELECT ok AS id, lyr, ryr, lst, rst, round(poss, 6)::DOUBLE AS poss FROM ans WHERE poss > 0")
def possible_year_status(spark, d):
    """Conjunction over two conflicting attributes: product of the attributes' probabilities."""
    return _year_status(spark, d).select(F.col("key").alias("id"), F.col("l_yr").alias("lyr"), F.col("r_yr").alias("ryr"), F.col("l_status").alias("lst"), F.col("r_status").alias("rst"), R6("poss").alias("poss"))


@query(f"WITH {ORD}, {ORD_POSS} SELECT ok AS id, round(poss, 6)::DOUBLE AS poss FROM ans WHERE poss = 1")
def certain_year_status(spark, d):
    """Certain answers only."""
    return ej.certain(_year_status(spark, d)).select(F.col("key").alias("id"), R6("poss").alias("poss"))


@query(f"WITH {ORD}, {ORD_POSS} SELECT ok AS id, round(poss, 6)::DOUBLE AS poss FROM ans WHERE poss >= 0.5")
def min_poss_year_status(spark, d):
    """Answers with at least a given possibility."""
    a, b, spec = wl.orders_lines(spark, d)
    return ej.possible_select(ej.match(a, b, spec), wl.YEAR_STATUS, spec, 0.5).select(F.col("key").alias("id"), R6("poss").alias("poss"))


@query(f"WITH {ORD}, {ORD_POSS} SELECT ok AS id, round(poss, 6)::DOUBLE AS poss FROM ans WHERE poss > 0 ORDER BY poss DESC, ok LIMIT 100")
def topk_possible(spark, d):
    """The hundred most possible answers."""
    return ej.top_k(_year_status(spark, d), 100, ["key"]).select(F.col("key").alias("id"), R6("poss").alias("poss"))


@query(f"WITH {ORD}, a AS (SELECT ok, ((lyr IN (1997, 1999))::INT + (ryr IN (1997, 1999))::INT) / 2.0 AS poss FROM ord) SELECT ok AS id, round(poss, 6)::DOUBLE AS poss FROM a WHERE poss > 0")
def disjunctive_select(spark, d):
    """Disjunction on one attribute: masses of all satisfying candidates."""
    a, b, spec = wl.orders_lines(spark, d)
    q, _ = ej.query(a, b, spec, (Or((Pred("yr", "=", 1997), Pred("yr", "=", 1999))),))
    return q.select(F.col("key").alias("id"), R6("poss").alias("poss"))


@query(f"WITH {ORD}, a AS (SELECT ok, 1 - (1 - ((lyr = 1997)::INT + (ryr = 1997)::INT) / 2.0) * (1 - ((lst = 'P')::INT + (rst = 'P')::INT) / 2.0) AS poss FROM ord) SELECT ok AS id, round(poss, 6)::DOUBLE AS poss FROM a WHERE poss > 0")
def disjunctive_across(spark, d):
    """Disjunction across attributes under independence."""
    a, b, spec = wl.orders_lines(spark, d)
    return ej.any_of(ej.match(a, b, spec), wl.YEAR_STATUS, spec).select(F.col("key").alias("id"), R6("poss").alias("poss"))


@query(f"WITH {ORD}, a AS (SELECT ok, ((lyr BETWEEN 1996 AND 1998 AND lyr <> 1997)::INT + (ryr BETWEEN 1996 AND 1998 AND ryr <> 1997)::INT) / 2.0 AS poss FROM ord) SELECT ok AS id, round(poss, 6)::DOUBLE AS poss FROM a WHERE poss > 0")
def same_attribute_select(spark, d):
    """Several predicates on one attribute: intersected before they become one factor."""
    a, b, spec = wl.orders_lines(spark, d)
    q, _ = ej.query(a, b, spec, (Pred("yr", "between", (1996, 1998)), Pred("yr", "<>", 1997)))
    return q.select(F.col("key").alias("id"), R6("poss").alias("poss"))


@query(f"""WITH {ORD}, {ORD_POSS} SELECT priority, count(*) FILTER (WHERE poss = 1) AS certain_count, count(*) AS possible_count, round(sum(poss), 6)::DOUBLE AS expected_count, round(sum(poss * price), 2)::DOUBLE AS expected_sum FROM ans WHERE poss > 0 GROUP BY priority""")
def expected_aggregates(spark, d):
    """Aggregates over uncertain answers."""
    return ms.expected_aggregates(_year_status(spark, d), ["priority"], F.col("price"))


# ---- incompatible keys

@query("""WITH a AS (SELECT s_suppkey AS sk, s_nationkey AS nat, n_regionkey AS reg, s_acctbal AS bal FROM supplier JOIN nation ON s_nationkey = n_nationkey)
SELECT sk, c_custkey AS ck, bal AS lbal, c_acctbal AS rbal, round(1 / 5.0, 6)::DOUBLE AS p_same FROM a, customer WHERE nat = c_nationkey AND abs(bal - c_acctbal) <= 50""")
def ej_supplier_customer(spark, d):
    """No common key: nation dominant, balance bounded, region and nation related."""
    m = ej.match(*wl.suppliers_customers(spark, d))
    return m.select(F.col("l_key").alias("sk"), F.col("r_key").alias("ck"), F.col("l_bal").alias("lbal"), F.col("r_bal").alias("rbal"), R6("p_same").alias("p_same"))


@query("""WITH a AS (SELECT s_suppkey AS sk, n_regionkey AS reg, s_acctbal AS bal FROM supplier JOIN nation ON s_nationkey = n_nationkey), b AS (SELECT c_custkey AS ck, n_regionkey AS reg, n_name, c_acctbal AS bal FROM customer JOIN nation ON c_nationkey = n_nationkey)
SELECT sk, ck, n_name AS nation, a.bal AS lbal, b.bal AS rbal FROM a, b WHERE a.reg = b.reg AND abs(a.bal - b.bal) <= 50""")
def ej_supplier_customer_region(spark, d):
    """Only a hierarchy and a bound to go by."""
    m = ej.match(*wl.suppliers_customers(spark, d, dominant=False))
    return m.select(F.col("l_key").alias("sk"), F.col("r_key").alias("ck"), F.col("r_nation").alias("nation"), F.col("l_bal").alias("lbal"), F.col("r_bal").alias("rbal"))


@query(f"WITH {parts_cte()} SELECT ak, bk, brand, noun, name, lsize, rsize, round(p_same, 6)::DOUBLE AS p_same FROM pairs WHERE p_same > 0")
def ej_parts(spark, d):
    """Dominant, bounded, unbounded and related attributes together."""
    return _parts_out(ej.match(*wl.parts(spark, d)))


def _parts_out(m):
    return m.select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), F.col("l_brand").alias("brand"), F.col("l_noun").alias("noun"), F.col("r_name").alias("name"), F.col("l_size").alias("lsize"), F.col("r_size").alias("rsize"), R6("p_same").alias("p_same"))


@query(f"""WITH {parts_cte()}, v AS (SELECT ak, bk, name AS v, 0.5 AS p FROM pairs WHERE p_same > 0 UNION ALL
  SELECT ak, bk, adj || ' ' || noun, 1 / 16.0 FROM pairs, (VALUES ('blue'),('cold'),('hot'),('large'),('new'),('old'),('red'),('small')) t(adj) WHERE p_same > 0)
SELECT ak, bk, v AS value, round(sum(p), 6)::DOUBLE AS prob FROM v GROUP BY ak, bk, v""")
def ej_parts_fine(spark, d):
    """The integrated fine attribute: half on the fine value, half spread over the coarse value's children."""
    return ej.entity_candidates(*wl.parts(spark, d), "name", R6).select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), F.col("v").alias("value"), F.col("p").alias("prob"))


@query(f"""WITH {parts_cte()} SELECT ak, bk, brand, noun, name, lsize, rsize, round(p_same * (1 - abs(lsize - rsize) / (49.0 + 1e-9)), 6)::DOUBLE AS p_same FROM pairs WHERE p_same * (1 - abs(lsize - rsize) / (49.0 + 1e-9)) >= 0.1225 - 1e-12""")
def ej_parts_alpha(spark, d):
    """Cut on the same-entity possibility, with the similarity kernel."""
    a, b, spec = wl.parts(spark, d)
    return _parts_out(ej.match(a, b, spec, alpha=0.1225, kernel="similarity"))


@query(f"WITH {parts_cte(nulls=True)} SELECT ak, bk, brand, noun, name, lsize, rsize, round(p_same, 6)::DOUBLE AS p_same FROM pairs WHERE p_same > 0")
def ej_parts_nulls(spark, d):
    """Unknown sizes: they separate nothing and count as spread over the domain."""
    return _parts_out(ej.match(*wl.parts(spark, d, nulls=True)))


@query("""WITH t AS (SELECT doc_id, lang, n_chars, CAST(substr(source, 4) AS INTEGER) AS n FROM documents)
SELECT a.doc_id AS ak, b.doc_id AS bk, a.lang, a.n_chars AS lchars, b.n_chars AS rchars FROM t a, t b WHERE a.n < 10 AND b.n >= 10 AND a.lang = b.lang AND abs(a.n_chars - b.n_chars) <= 5""")
def ej_documents(spark, d):
    """Texts from two groups of sources: language dominant, length bounded."""
    m = ej.match(*wl.documents_sources(spark, d))
    return m.select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), F.col("l_lang").alias("lang"), F.col("l_n_chars").alias("lchars"), F.col("r_n_chars").alias("rchars"))


@query("""WITH RECURSIVE t AS (SELECT doc_id, lang, n_chars, CAST(substr(source, 4) AS INTEGER) AS n FROM documents), e AS (
  SELECT a.doc_id AS x, b.doc_id + 1000000000 AS y FROM t a, t b WHERE a.n < 10 AND b.n >= 10 AND a.lang = b.lang AND abs(a.n_chars - b.n_chars) <= 5),
 u AS (SELECT x, y FROM e UNION SELECT y, x FROM e), r(id, m) AS (SELECT x, x FROM u UNION SELECT u.y, r.m FROM r JOIN u ON u.x = r.id)
SELECT id, min(m) AS entity FROM r GROUP BY id""")
def resolve_entities(spark, d):
    """Matched pairs clustered into entities."""
    return ej.entities(*wl.documents_sources(spark, d), offset=1_000_000_000)


# ---- local processing

_LEFT = "SELECT p_partkey AS ak, p_brand AS brand, p_size AS size FROM part WHERE p_partkey % 2 = 0 AND p_brand IN ('Brand#1','Brand#2','Brand#3','Brand#4','Brand#5') AND p_size <= 32 AND split_part(p_name, ' ', 2) = 'ring'"
_RIGHT = "SELECT p_partkey AS bk, p_brand AS brand, p_name AS name, p_size AS size, p_retailprice AS price FROM part WHERE p_partkey % 2 = 1 AND split_part(p_name, ' ', 2) = 'ring' AND p_brand IN ('Brand#1','Brand#2','Brand#3','Brand#4','Brand#5') AND p_size <= 32 AND p_retailprice <= 975"


@query(_LEFT)
def local_parts_left(spark, d):
    """What the left site ships after local processing."""
    a, b, spec = wl.parts(spark, d, ring=True)
    return ej.sites(a, b, spec, localize(wl.PARTS_QUERY, spec))[0].select(F.col("l_key").alias("ak"), F.col("l_brand").alias("brand"), F.col("l_size").alias("size"))


@query(_RIGHT)
def local_parts_right(spark, d):
    """What the right site ships after local processing."""
    a, b, spec = wl.parts(spark, d, ring=True)
    return ej.sites(a, b, spec, localize(wl.PARTS_QUERY, spec))[1].select(F.col("r_key").alias("bk"), F.col("r_brand").alias("brand"), F.col("r_name").alias("name"), F.col("r_size").alias("size"), "price")


@query(f"WITH {parts_cte(ring=True)}, {PQ} SELECT ak, bk, round(poss, 6)::DOUBLE AS poss FROM ans WHERE poss > 0")
def local_parts_query(spark, d):
    """The localized query over incompatible keys."""
    a, b, spec = wl.parts(spark, d, ring=True)
    return ej.query(a, b, spec, wl.PARTS_QUERY)[0].select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), R6("poss").alias("poss"))


@query(f"WITH {parts_cte(nulls=True)}, {PQ} SELECT ak, bk, round(poss, 6)::DOUBLE AS poss FROM ans WHERE poss > 0")
def local_parts_nulls(spark, d):
    """The localized query with unknown sizes and several parents: filters apply only where both values are known."""
    a, b, spec = wl.parts(spark, d, nulls=True)
    return ej.query(a, b, spec, wl.PARTS_QUERY)[0].select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), R6("poss").alias("poss"))


@query("SELECT 0::BIGINT AS ak, 0::BIGINT AS bk, 0.0::DOUBLE AS poss WHERE false")
def local_empty(spark, d):
    """A coarse predicate that no parent of the fine values satisfies: the right site's fine values are read, nothing is joined."""
    a, b, spec = wl.parts(spark, d, ring=True)
    held = b.select("name").where(F.col("name").isin(wl.PARTS.leaf_list)).distinct().collect()
    spec = replace(spec, related=(replace(spec.related[0], fine_domain=tuple(sorted(r[0] for r in held))),))
    q, _ = ej.query(a, b, spec, (Pred("noun", "=", "bolt"), Pred("size", "<=", 30)))
    return q.select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), R6("poss").alias("poss"))


@query(f"""WITH {CUST} SELECT ck AS id, lseg, rseg FROM cust WHERE ck BETWEEN 100 AND 400""")
def local_key_predicate(spark, d):
    """A key predicate goes to both sites, through the conversion on the right."""
    a, b, spec = wl.customers(spark, d)
    q, _ = ej.query(a, b, spec, (Pred("ck", "between", (100, 400)),))
    return q.select(F.col("key").alias("id"), F.col("l_seg").alias("lseg"), F.col("r_seg").alias("rseg"))


def _relaxed(spark, d, pred, attr=None):
    attr = attr or Common("size", "p_size", "p_size", 2)
    p = wl.table(spark, d, "part")
    return p.where(relax(pred, attr).column(F.col("p_size"))).select(F.col("p_partkey").alias("id"), F.col("p_size").alias("size"))


@query("SELECT p_partkey AS id, p_size AS size FROM part WHERE EXISTS (SELECT 1 FROM range(-100, 200) t(v) WHERE v = 30 AND abs(v - p_size) <= 2)")
def relax_eq(spark, d):
    """Equality relaxed by the bound to both sides."""
    return _relaxed(spark, d, Pred("size", "=", 30))


@query("SELECT p_partkey AS id, p_size AS size FROM part WHERE EXISTS (SELECT 1 FROM range(-100, 200) t(v) WHERE v >= 30 AND abs(v - p_size) <= 2)")
def relax_ge(spark, d):
    return _relaxed(spark, d, Pred("size", ">=", 30))


@query("SELECT p_partkey AS id, p_size AS size FROM part WHERE EXISTS (SELECT 1 FROM range(-100, 200) t(v) WHERE v <= 30 AND abs(v - p_size) <= 2)")
def relax_le(spark, d):
    return _relaxed(spark, d, Pred("size", "<=", 30))


@query("SELECT p_partkey AS id, p_size AS size FROM part WHERE p_size > 28")
def relax_strict(spark, d):
    """Strict comparisons shift and stay strict."""
    return _relaxed(spark, d, Pred("size", ">", 30))


@query("SELECT p_partkey AS id, p_size AS size FROM part WHERE EXISTS (SELECT 1 FROM range(-100, 200) t(v) WHERE v IN (10, 40) AND abs(v - p_size) <= 2)")
def relax_in(spark, d):
    return _relaxed(spark, d, Pred("size", "in", (10, 40)))


@query("SELECT p_partkey AS id, p_size AS size FROM part WHERE p_size BETWEEN 8 AND 22")
def relax_between(spark, d):
    return _relaxed(spark, d, Pred("size", "between", (10, 20)))


@query("SELECT p_partkey AS id, p_size AS size FROM part")
def relax_open(spark, d):
    """Inequality, or an attribute without a bound, relaxes to everything."""
    return _relaxed(spark, d, Pred("size", "<>", 30))


@query("""WITH p(v, x) AS (VALUES ('1-URGENT', 0), ('2-HIGH', 1), ('3-MEDIUM', 3), ('4-NOT SPECIFIED', 6), ('5-LOW', 10))
SELECT o_orderkey AS id, o_orderpriority AS priority FROM orders JOIN p ON o_orderpriority = v WHERE EXISTS (SELECT 1 FROM p q WHERE q.v IN ('2-HIGH') AND abs(q.x - p.x) <= 2)""")
def relax_nonnumeric(spark, d):
    """An ordered nominal attribute: every value within the bound of a satisfying one."""
    r = relax(Pred("priority", "=", "2-HIGH"), Common("priority", "p", "p", 2, wl.PRIORITIES))
    return wl.table(spark, d, "orders").where(r.column(F.col("o_orderpriority"))).select(F.col("o_orderkey").alias("id"), F.col("o_orderpriority").alias("priority"))


@query("SELECT 0::BIGINT AS missing, 0::BIGINT AS extra, 0.0::DOUBLE AS max_deviation")
def rewrite_equivalence(spark, d):
    """Localized against centralized: no answer missing, none extra, equal possibilities."""
    a, b, spec = wl.parts(spark, d, ring=True)
    return ms.difference(ej.query(a, b, spec, wl.PARTS_QUERY)[0], bl.centralized(a, b, spec, wl.PARTS_QUERY), ["l_key", "r_key"])


@query("SELECT 0::BIGINT AS missing, 0::BIGINT AS extra, 0.0::DOUBLE AS max_deviation")
def rewrite_equivalence_nulls(spark, d):
    a, b, spec = wl.parts(spark, d, nulls=True)
    return ms.difference(ej.query(a, b, spec, wl.PARTS_QUERY)[0], bl.centralized(a, b, spec, wl.PARTS_QUERY), ["l_key", "r_key"])


# ---- baselines

@query(f"WITH {parts_cte(ring=True)}, {PQ} SELECT ak, bk, round(poss, 6)::DOUBLE AS poss FROM ans WHERE poss > 0")
def centralized_parts(spark, d):
    """Both whole relations shipped, joined, then selected."""
    a, b, spec = wl.parts(spark, d, ring=True)
    return bl.centralized(a, b, spec, wl.PARTS_QUERY).select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), R6("poss").alias("poss"))


@query(f"""WITH {CUST}, {ORD} SELECT 'segment' AS workload, count(*) FILTER (WHERE lseg = 'BUILDING' AND rseg = 'BUILDING') AS found, count(*) FILTER (WHERE lseg = 'BUILDING' OR rseg = 'BUILDING') AS actual FROM cust
UNION ALL SELECT 'year_status', count(*) FILTER (WHERE lyr = 1997 AND ryr = 1997 AND lst = 'P' AND rst = 'P'), count(*) FILTER (WHERE (lyr = 1997 OR ryr = 1997) AND (lst = 'P' OR rst = 'P')) FROM ord""")
def naive_pushdown_loss(spark, d):
    """Answers that unchanged predicates at both sites find, of all possible answers."""
    out = None
    for name, (a, b, spec), preds in (("segment", wl.customers(spark, d), BUILDING), ("year_status", wl.orders_lines(spark, d), wl.YEAR_STATUS)):
        n = bl.naive_pushdown(a, b, spec, preds).agg(F.count(F.lit(1)).alias("found"))
        t = bl.centralized(a, b, spec, preds).agg(F.count(F.lit(1)).alias("actual"))
        row = n.crossJoin(t).select(F.lit(name).alias("workload"), "found", "actual")
        out = row if out is None else out.unionByName(row)
    return out


@query(f"WITH {CUST} SELECT ck AS id, lseg AS seg, lnat AS nat FROM cust WHERE lseg = rseg AND lnat = rnat AND lseg = 'BUILDING'")
def plain_join(spark, d):
    """Equality on key and shared attributes: conflicting entities are lost."""
    a, b, spec = wl.customers(spark, d)
    return bl.plain_join(a, b, spec, BUILDING).select(F.col("l_key").alias("id"), F.col("l_seg").alias("seg"), F.col("l_nat").alias("nat"))


@query("""WITH a AS (SELECT p_partkey AS ak, p_brand AS brand, p_size AS size FROM part WHERE p_partkey % 2 = 0 AND p_partkey % 26 <> 0), b AS (SELECT p_partkey AS bk, p_brand AS brand, p_size AS size FROM part WHERE p_partkey % 2 = 1)
SELECT ak, bk FROM a, b WHERE a.brand = b.brand AND abs(a.size - b.size) <= 2""")
def strict_join(spark, d):
    """Entity matching without missing data or hierarchies."""
    a, b, spec = wl.parts(spark, d, nulls=True)
    return bl.strict_entity_join(a, b, spec).select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"))


@query("""WITH a AS (SELECT p_partkey AS k, p_brand AS b, split_part(p_name, ' ', 2) AS n FROM part WHERE p_partkey % 2 = 0), c AS (SELECT p_partkey AS k, p_brand AS b, split_part(p_name, ' ', 2) AS n FROM part WHERE p_partkey % 2 = 1 AND split_part(p_name, ' ', 2) = 'ring')
SELECT 'left' AS site, k AS id FROM a WHERE EXISTS (SELECT 1 FROM c WHERE c.b = a.b AND c.n = a.n) UNION ALL SELECT 'right', k FROM c WHERE EXISTS (SELECT 1 FROM a WHERE c.b = a.b AND c.n = a.n)""")
def semijoin_parts(spark, d):
    """Rows that a semijoin on the blocking values leaves at each site."""
    a, b, spec = wl.parts(spark, d, ring=True)
    l, r = bl.semijoin_reduce(a, b, spec)  # noqa: E741
    return l.select(F.lit("left").alias("site"), F.col("l_key").alias("id")).unionByName(r.select(F.lit("right").alias("site"), F.col("r_key").alias("id")))


_AB = "p_brand IN ('Brand#1','Brand#2','Brand#3','Brand#4','Brand#5')"
_A, _B = "FROM part WHERE p_partkey % 2 = 0", "FROM part WHERE p_partkey % 2 = 1 AND split_part(p_name, ' ', 2) = 'ring'"


@query(f"""SELECT 'none' AS step, (SELECT count(*) {_A}) AS left_rows, (SELECT count(*) {_B}) AS right_rows
UNION ALL SELECT 'private', (SELECT count(*) {_A}), (SELECT count(*) {_B} AND p_retailprice <= 975)
UNION ALL SELECT 'dominant', (SELECT count(*) {_A} AND {_AB}), (SELECT count(*) {_B} AND p_retailprice <= 975 AND {_AB})
UNION ALL SELECT 'relaxed', (SELECT count(*) {_A} AND {_AB} AND p_size <= 32), (SELECT count(*) {_B} AND p_retailprice <= 975 AND {_AB} AND p_size <= 32)
UNION ALL SELECT 'hierarchy', (SELECT count(*) {_A} AND {_AB} AND p_size <= 32 AND split_part(p_name, ' ', 2) = 'ring'), (SELECT count(*) {_B} AND p_retailprice <= 975 AND {_AB} AND p_size <= 32)""")
def ablation_rows_shipped(spark, d):
    """Rows each site ships as the groups of rules are added one by one."""
    a, b, spec = wl.parts(spark, d, ring=True)
    out = None
    for name, plan in bl.ablation(spec, wl.PARTS_QUERY):
        l, r = ej.sites(a, b, spec, plan)  # noqa: E741
        row = l.agg(F.count(F.lit(1)).alias("left_rows")).crossJoin(r.agg(F.count(F.lit(1)).alias("right_rows"))).select(F.lit(name).alias("step"), "left_rows", "right_rows")
        out = row if out is None else out.unionByName(row)
    return out


# ---- measures

@query(f"""SELECT 'left' AS site, count(*) AS row_count, coalesce(sum(8 + strlen(p_brand) + strlen(p_type) + 4 + strlen(split_part(p_name, ' ', 2))), 0)::BIGINT AS byte_count {_A} AND {_AB} AND p_size <= 32 AND split_part(p_name, ' ', 2) = 'ring'
UNION ALL SELECT 'right', count(*), coalesce(sum(8 + strlen(p_brand) + strlen(p_type) + 4 + strlen(p_name) + 8), 0)::BIGINT {_B} AND p_retailprice <= 975 AND {_AB} AND p_size <= 32""")
def rows_shipped(spark, d):
    """Rows and bytes of the localized relations."""
    a, b, spec = wl.parts(spark, d, ring=True)
    return ms.shipped(*ej.sites(a, b, spec, localize(wl.PARTS_QUERY, spec)))


@query(f"""SELECT 'left' AS site, count(*) AS row_count, coalesce(sum(8 + strlen(p_brand) + strlen(p_type) + 4 + strlen(split_part(p_name, ' ', 2))), 0)::BIGINT AS byte_count {_A}
UNION ALL SELECT 'right', count(*), coalesce(sum(8 + strlen(p_brand) + strlen(p_type) + 4 + strlen(p_name) + 8), 0)::BIGINT {_B}""")
def bytes_centralized(spark, d):
    """Rows and bytes of the whole relations, which the centralized plan ships."""
    a, b, spec = wl.parts(spark, d, ring=True)
    return ms.shipped(*ej.sites(a, b, spec))


@query("""WITH a AS (SELECT p_brand AS b, split_part(p_name, ' ', 2) AS n FROM part WHERE p_partkey % 2 = 0), c AS (SELECT p_brand AS b, split_part(p_name, ' ', 2) AS n FROM part WHERE p_partkey % 2 = 1)
SELECT count(*) AS candidate_pairs, count(DISTINCT (a.b, a.n)) AS blocks FROM a JOIN c ON a.b = c.b AND a.n = c.n""")
def candidate_pairs(spark, d):
    """Pairs that blocking on brand and noun compares, from block sizes alone."""
    a, b, spec = wl.parts(spark, d)
    l, r = ej.sites(a, b, spec)  # noqa: E741
    return ms.candidate_pairs(l, r, [F.col("l_brand"), F.col("l_noun")], [F.col("r_brand"), wl.PARTS.parent_of(F.col("r_name"))])


@query(f"""WITH {ORD} SELECT 'yr' AS attribute, count(*) AS pairs, count(*) FILTER (WHERE lyr <> ryr) AS conflicts, round(count(*) FILTER (WHERE lyr <> ryr) / count(*), 6)::DOUBLE AS rate FROM ord
UNION ALL SELECT 'status', count(*), count(*) FILTER (WHERE lst <> rst), round(count(*) FILTER (WHERE lst <> rst) / count(*), 6)::DOUBLE FROM ord""")
def conflict_rate(spark, d):
    """Share of integrated rows whose sources disagree, by attribute."""
    a, b, spec = wl.orders_lines(spark, d)
    return ms.conflicts(ej.match(a, b, spec), spec)


@query(f"""WITH {CUST}, a AS (SELECT c_custkey AS k, c_nationkey AS n, c_acctbal AS b FROM customer WHERE c_custkey % 3 <> 0), b AS (SELECT c_custkey AS k, c_nationkey AS n, CASE WHEN c_custkey % 7 = 0 THEN c_acctbal + 3 ELSE c_acctbal END AS b FROM customer WHERE c_custkey % 5 <> 0),
m AS (SELECT a.k AS x, b.k AS y FROM a, b WHERE a.n = b.n AND abs(a.b - b.b) <= 5)
SELECT (SELECT count(*) FROM m) AS found, (SELECT count(*) FROM cust) AS actual, (SELECT count(*) FROM m WHERE x = y) AS correct,
  round((SELECT count(*) FROM m WHERE x = y) / (SELECT count(*) FROM m), 6)::DOUBLE AS precision, round((SELECT count(*) FROM m WHERE x = y) / (SELECT count(*) FROM cust), 6)::DOUBLE AS recall""")
def match_precision_recall(spark, d):
    """Two views of customers with the key hidden: matching on what is left, scored against the hidden key."""
    from mergewise.plans.spec import JoinSpec

    c = wl.table(spark, d, "customer")
    a = c.where("c_custkey % 3 <> 0").select(F.col("c_custkey").alias("x"), F.col("c_nationkey").alias("nat"), F.col("c_acctbal").alias("bal"))
    b = c.where("c_custkey % 5 <> 0").select(F.col("c_custkey").alias("y"), F.col("c_nationkey").alias("nat"), F.when(F.col("c_custkey") % 7 == 0, F.col("c_acctbal") + 3).otherwise(F.col("c_acctbal")).alias("bal"))
    m = ej.match(a, b, JoinSpec("x", "y", None, (Common("nat", "nat", "nat", 0), Common("bal", "bal", "bal", 5.0)))).select(F.col("l_key").alias("x"), F.col("r_key").alias("y"))
    truth = a.join(b, F.col("x") == F.col("y")).select("x", "y")
    return ms.precision_recall(m, truth, ["x", "y"])


@query(f"WITH {ORD} SELECT round(avg(CASE WHEN lyr = ryr THEN 0.0 ELSE 1.0 END), 6)::DOUBLE AS year_entropy, round(avg((lyr <> ryr)::INT), 6)::DOUBLE AS year_conflicts FROM ord")
def uncertainty(spark, d):
    """Mean entropy and share of indefinite values of an integrated attribute."""
    j = ej.entity_join(*wl.orders_lines(spark, d))
    return j.agg(R6(F.avg(pv.pv_entropy(F.col("yr")))).alias("year_entropy"), R6(F.avg((~pv.pv_is_definite(F.col("yr"))).cast("int"))).alias("year_conflicts"))


@query("""WITH s AS (SELECT (SELECT count(*) FROM part WHERE p_partkey % 2 = 0) * 30.0 AS l, (SELECT count(*) FROM part WHERE p_partkey % 2 = 1) * 40.0 AS r)
SELECT CASE WHEN 200 * 12.0 + r * 0.1 <= least(l, r, l + r, 200 * 12.0 + l * 0.1) THEN 'keys_of_left_then_right_rows' WHEN 200 * 12.0 + l * 0.1 <= least(l, r) THEN 'keys_of_right_then_left_rows' WHEN l <= r THEN 'left_to_right' ELSE 'right_to_left' END AS plan,
  least(l, r, 200 * 12.0 + r * 0.1, 200 * 12.0 + l * 0.1)::DOUBLE AS cost FROM s""")
def shipping_choice(spark, d):
    """Cheapest way of bringing two relations together, from their sizes."""
    a, b, _ = wl.parts(spark, d)
    s = ms.choose_shipping(a.count(), 30.0, b.count(), 40.0, 200, 200, 12.0, 0.1, 0.1)
    return spark.createDataFrame([(s.plan, s.cost)], "plan string, cost double")


# ---- tuples without partners, deeper hierarchies, several related pairs, key and distance tables

_PAIRS_I1 = "a AS (SELECT s_suppkey AS sk, s_nationkey AS nat, s_acctbal AS bal FROM supplier), m AS (SELECT sk, c_custkey AS ck FROM a, customer WHERE nat = c_nationkey AND abs(bal - c_acctbal) <= 50)"


@query(f"WITH {_PAIRS_I1} SELECT sk, bal FROM a WHERE sk NOT IN (SELECT sk FROM m)")
def ej_incompatible_anti(spark, d):
    """Left tuples that share an entity with no right tuple, without a common key."""
    return ej.match(*wl.suppliers_customers(spark, d), how="left_anti").select(F.col("l_key").alias("sk"), F.col("l_bal").alias("bal"))


@query(f"WITH {_PAIRS_I1} SELECT DISTINCT sk FROM m")
def ej_incompatible_semi(spark, d):
    return ej.match(*wl.suppliers_customers(spark, d), how="left_semi").select(F.col("l_key").alias("sk"))


@query(f"""WITH {_PAIRS_I1} SELECT sk, ck, round(1 / 5.0, 6)::DOUBLE AS p_same FROM m UNION ALL SELECT sk, NULL, NULL FROM a WHERE sk NOT IN (SELECT sk FROM m)
UNION ALL SELECT NULL, c_custkey, NULL FROM customer WHERE c_custkey NOT IN (SELECT ck FROM m)""")
def ej_incompatible_full(spark, d):
    """Pairs that may be one entity, and the tuples of either site that no pair names."""
    m = ej.match(*wl.suppliers_customers(spark, d), how="full")
    return m.select(F.col("l_key").alias("sk"), F.col("r_key").alias("ck"), R6("p_same").alias("p_same"))


_DEEP = """a AS (SELECT s_suppkey AS sk, s_acctbal AS bal, CASE WHEN s_suppkey % 3 = 0 THEN 'WORLD' ELSE r_name END AS place FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
b AS (SELECT c_custkey AS ck, c_acctbal AS bal, n_name AS nation, r_name AS region FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
j AS (SELECT sk, ck, place, nation, region, CASE WHEN place = 'WORLD' THEN 1 / 25.0 ELSE 1 / 5.0 END AS p FROM a, b WHERE abs(a.bal - b.bal) <= 50 AND (place = 'WORLD' OR place = region))"""


def _deep(spark, d):
    """Suppliers known by region or only as somewhere in the world, customers by nation: three levels."""
    a, b, spec = wl.suppliers_customers(spark, d, dominant=False)
    h = spec.related[0].hierarchy
    tree = Hierarchy([*((c, p) for c, p in h.parent.items()), *((p, "WORLD") for p in h.children)])
    a = a.withColumn("region", F.when(F.col("sk") % 3 == 0, "WORLD").otherwise(F.col("region")))
    return a, b, JoinSpec("sk", "ck", None, spec.common, (Related("region", "nation", "region", "nation", tree),))


@query(f"WITH {_DEEP} SELECT sk, ck, place, nation, round(p, 6)::DOUBLE AS p_same FROM j")
def ej_deep_hierarchy(spark, d):
    """Coarse values one or two levels above the fine value."""
    m = ej.match(*_deep(spark, d))
    return m.select(F.col("l_key").alias("sk"), F.col("r_key").alias("ck"), F.col("l_region").alias("place"), F.col("r_nation").alias("nation"), R6("p_same").alias("p_same"))


@query(f"""WITH {_DEEP}, v AS (SELECT sk, ck, nation AS v, 0.5 AS q FROM j UNION ALL SELECT sk, ck, n_name, 0.5 * p FROM j, nation JOIN region ON n_regionkey = r_regionkey WHERE place = 'WORLD' OR place = r_name)
SELECT sk, ck, v AS value, round(sum(q), 6)::DOUBLE AS prob FROM v GROUP BY sk, ck, v""")
def ej_deep_fine(spark, d):
    """The integrated fine attribute where the coarse value has 5 or 25 leaves."""
    return ej.entity_candidates(*_deep(spark, d), "nation", R6).select(F.col("l_key").alias("sk"), F.col("r_key").alias("ck"), F.col("v").alias("value"), F.col("p").alias("prob"))


@query(f"WITH {_DEEP} SELECT sk, ck, round(((nation IN ('NATION_1', 'NATION_7'))::INT + p * (SELECT count(*) FROM nation JOIN region ON n_regionkey = r_regionkey WHERE n_name IN ('NATION_1', 'NATION_7') AND (place = 'WORLD' OR r_name = place))) / 2, 6)::DOUBLE AS poss FROM j WHERE poss > 0")
def possible_deep(spark, d):
    """Selection on the fine attribute of a three-level hierarchy, localized: the coarse side keeps the nodes above a satisfying leaf."""
    a, b, spec = _deep(spark, d)
    q, _ = ej.query(a, b, spec, (Pred("nation", "in", ("NATION_1", "NATION_7")),))
    return q.select(F.col("l_key").alias("sk"), F.col("r_key").alias("ck"), R6("poss").alias("poss"))


@query("""WITH a AS (SELECT p_partkey AS ak, split_part(p_name, ' ', 2) AS noun, substr(p_brand, 7, 1) AS line, p_size AS size FROM part WHERE p_partkey % 2 = 0), b AS (SELECT p_partkey AS bk, p_name AS name, p_brand AS brand, p_size AS size FROM part WHERE p_partkey % 2 = 1),
n AS (SELECT substr(p_brand, 7, 1) AS line, count(DISTINCT p_brand) AS k FROM part GROUP BY ALL)
SELECT ak, bk, round(1 / 8.0 / k, 6)::DOUBLE AS p_same FROM a JOIN n USING (line), b WHERE a.noun = split_part(b.name, ' ', 2) AND a.line = substr(b.brand, 7, 1) AND abs(a.size - b.size) <= 1""")
def ej_two_related(spark, d):
    """Two related pairs at once: noun and name, product line and brand."""
    p = wl.table(spark, d, "part")
    line = F.substring("p_brand", 7, 1)
    brands = Hierarchy.of(p.select(F.col("p_brand").alias("child"), line.alias("parent")))
    a = p.where("p_partkey % 2 = 0").select(F.col("p_partkey").alias("ak"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"), line.alias("line"), F.col("p_size").alias("size"))
    b = p.where("p_partkey % 2 = 1").select(F.col("p_partkey").alias("bk"), F.col("p_name").alias("name"), F.col("p_brand").alias("brand"), F.col("p_size").alias("size"))
    spec = JoinSpec("ak", "bk", None, (Common("size", "size", "size", 1),), (Related("noun", "name", "noun", "name", wl.PARTS), Related("line", "brand", "line", "brand", brands)))
    return ej.match(a, b, spec).select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), R6("p_same").alias("p_same"))


@query(f"WITH {CUST} SELECT ck AS id, lseg, rseg FROM cust")
def ej_key_table(spark, d):
    """Two representations of a key, converted by a table whose uniqueness is checked first."""
    a, b, spec = wl.customers(spark, d)
    names = wl.table(spark, d, "customer").select("c_name", "c_custkey")
    m = ej.match(a, b, replace(spec, key_map=KeyTable(names, "c_name", "c_custkey").check()))
    return m.select(F.col("key").alias("id"), F.col("l_seg").alias("lseg"), F.col("r_seg").alias("rseg"))


#: Distances between market segments: neighbours in the trade are close.
SEGMENTS = Pairs((("BUILDING", "FURNITURE", 1.0), ("BUILDING", "HOUSEHOLD", 2.0), ("FURNITURE", "HOUSEHOLD", 1.0), ("AUTOMOBILE", "MACHINERY", 1.0), ("AUTOMOBILE", "BUILDING", 4.0), ("MACHINERY", "BUILDING", 3.0)))
_SEG = "p(x, y) AS (VALUES ('BUILDING', 'FURNITURE'), ('FURNITURE', 'HOUSEHOLD'), ('AUTOMOBILE', 'MACHINERY')), near AS (SELECT x, y FROM p UNION ALL SELECT y, x FROM p UNION ALL SELECT DISTINCT c_mktsegment, c_mktsegment FROM customer)"


@query(f"""WITH {_SEG}, a AS (SELECT c_custkey AS x, c_nationkey AS n, c_mktsegment AS s, c_acctbal AS b FROM customer WHERE c_custkey % 2 = 0), b AS (SELECT c_custkey AS y, c_nationkey AS n, c_mktsegment AS s, c_acctbal AS b FROM customer WHERE c_custkey % 2 = 1)
SELECT a.x, b.y, a.s AS ls, b.s AS rs FROM a, b JOIN near ON near.y = b.s WHERE a.n = b.n AND near.x = a.s AND abs(a.b - b.b) <= 200""")
def ej_distance_table(spark, d):
    """A nominal attribute whose distances stand in a table: the join blocks on the values within the bound."""
    c = wl.table(spark, d, "customer")
    side = lambda k, rest: c.where(f"c_custkey % 2 = {rest}").select(F.col("c_custkey").alias(k), F.col("c_nationkey").alias("nat"), F.col("c_mktsegment").alias("seg"), F.col("c_acctbal").alias("bal"))
    spec = JoinSpec("x", "y", None, (Common("nat", "nat", "nat", 0), Common("seg", "seg", "seg", 1.0, SEGMENTS), Common("bal", "bal", "bal", 200.0)))
    return ej.match(side("x", 0), side("y", 1), spec).select(F.col("l_key").alias("x"), F.col("r_key").alias("y"), F.col("l_seg").alias("ls"), F.col("r_seg").alias("rs"))


@query(f"WITH {_SEG} SELECT c_custkey AS id, c_mktsegment AS seg FROM customer WHERE EXISTS (SELECT 1 FROM near WHERE y = c_mktsegment AND x = 'BUILDING')")
def relax_distance_table(spark, d):
    """A predicate on a nominal attribute relaxed by its distance table."""
    r = relax(Pred("seg", "=", "BUILDING"), Common("seg", "seg", "seg", 1.0, SEGMENTS))
    return wl.table(spark, d, "customer").where(r.column(F.col("c_mktsegment"))).select(F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("seg"))


@query(f"WITH {parts_cte(nulls=True)}, {PQ} SELECT ak, bk, round(poss * p_same, 6)::DOUBLE AS score FROM ans WHERE poss > 0 ORDER BY poss * p_same DESC, ak, bk LIMIT 20")
def topk_product(spark, d):
    """The twenty best answers by possibility times same-entity possibility."""
    a, b, spec = wl.parts(spark, d, nulls=True)
    q = ej.query(a, b, spec, wl.PARTS_QUERY)[0]
    return ej.top_k(q, 20, ["l_key", "r_key"], "product").select(F.col("l_key").alias("ak"), F.col("r_key").alias("bk"), R6(F.col("poss") * F.col("p_same")).alias("score"))


# ---- shipping

_SEMI = f"""l AS (SELECT p_partkey AS k, p_brand AS b, floor(p_size / (2 * (1 + 1e-6) + 1e-9)) AS z {_A} AND {_AB} AND p_size <= 32 AND split_part(p_name, ' ', 2) = 'ring'),
r AS (SELECT p_partkey AS k, p_brand AS b, floor(p_size / (2 * (1 + 1e-6) + 1e-9)) AS z {_B} AND p_retailprice <= 975 AND {_AB} AND p_size <= 32)"""


@query(f"""WITH {_SEMI} SELECT 'left' AS site, k AS id FROM l WHERE EXISTS (SELECT 1 FROM r WHERE r.b = l.b AND abs(r.z - l.z) <= 1) UNION ALL SELECT 'right', k FROM r WHERE EXISTS (SELECT 1 FROM l WHERE r.b = l.b AND abs(r.z - l.z) <= 1)""")
def semijoin_bins(spark, d):
    """Local processing, then a semijoin on brand, noun and the bins of the bounded size."""
    a, b, spec = wl.parts(spark, d, ring=True)
    l, r = bl.semijoin_reduce(a, b, spec, localize(wl.PARTS_QUERY, spec), bands=True)  # noqa: E741
    return l.select(F.lit("left").alias("site"), F.col("l_key").alias("id")).unionByName(r.select(F.lit("right").alias("site"), F.col("r_key").alias("id")))


@query("SELECT 0::BIGINT AS lost, true AS few_extra")
def semijoin_bloom(spark, d):
    """A Bloom filter in place of the key values: keeps all rows that the exact semijoin keeps, and few others."""
    a, b, spec = wl.parts(spark, d, ring=True)
    exact, bloom = (bl.semijoin_reduce(a, b, spec, how=how)[0].select("l_key") for how in ("exact", "bloom"))
    sides = exact.withColumn("e", F.lit(1)).join(bloom.withColumn("b", F.lit(1)), "l_key", "full")
    return sides.agg(F.count_if(F.col("b").isNull()).alias("lost"), (F.count_if(F.col("e").isNull()) <= 1 + 0.02 * F.count(F.lit(1))).alias("few_extra"))


def _steps_sql(name, left, right, steps):
    one = lambda step, lw, rw: f"SELECT '{name}' AS workload, '{step}' AS step, (SELECT count(*) FROM {left} WHERE {lw}) AS left_rows, (SELECT count(*) FROM {right} WHERE {rw}) AS right_rows"
    return " UNION ALL ".join(one(*s) for s in steps)


_SHIP = f"""WITH ca AS (SELECT c_custkey AS k, c_mktsegment AS seg, c_acctbal AS bal FROM customer WHERE c_custkey % 3 <> 0),
cb AS (SELECT c_custkey AS k, CASE WHEN c_custkey % 7 = 0 THEN 'BUILDING' ELSE c_mktsegment END AS seg FROM customer WHERE c_custkey % 5 <> 0),
oa AS (SELECT o_orderkey AS k, year(o_orderdate) AS yr, o_orderstatus AS st FROM orders),
ob AS (SELECT l_orderkey AS k, min(year(l_shipdate)) AS yr, CASE WHEN min(l_linestatus) = max(l_linestatus) THEN min(l_linestatus) ELSE 'P' END AS st FROM lineitem GROUP BY l_orderkey),
ia AS (SELECT s_nationkey AS nat, s_acctbal AS bal, r_name AS region FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
ib AS (SELECT c_nationkey AS nat, c_acctbal AS bal, r_name AS region FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
pa AS (SELECT p_partkey AS k, p_brand, p_size, p_name {_A}), pb AS (SELECT p_partkey AS k, p_brand, p_size, p_name, p_retailprice {_B}),
{_SEMI},
s AS ({_steps_sql("customers", "ca", "cb", (("centralized", "true", "true"), ("naive", "seg = 'BUILDING' AND bal > 0", "seg = 'BUILDING'"), ("localized", "bal > 0", "true"), ("semijoin", "bal > 0 AND k IN (SELECT k FROM cb)", "k IN (SELECT k FROM ca WHERE bal > 0)")))}
UNION ALL {_steps_sql("orders", "oa", "ob", (("centralized", "true", "true"), ("naive", "yr = 1997 AND st = 'P'", "yr = 1997 AND st = 'P'"), ("localized", "true", "true"), ("semijoin", "k IN (SELECT k FROM ob)", "k IN (SELECT k FROM oa)")))}
UNION ALL {_steps_sql("documents", "documents", "labels", (("centralized", "true", "true"), ("naive", "lang = 'en'", "quality = 1"), ("localized", "lang = 'en'", "quality = 1"), ("semijoin", "lang = 'en' AND doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)", "quality = 1 AND doc_id IN (SELECT doc_id FROM documents WHERE lang = 'en')")))}
UNION ALL {_steps_sql("suppliers", "ia", "ib", (("centralized", "true", "true"), ("naive", "nat < 5 AND bal >= 5000", "nat < 5 AND bal >= 5000"), ("localized", "nat < 5 AND bal >= 4950", "nat < 5 AND bal >= 4950"), ("semijoin", "nat < 5 AND bal >= 4950 AND EXISTS (SELECT 1 FROM ib y WHERE y.nat = ia.nat AND y.bal >= 4950 AND abs(floor(y.bal / (50 * (1 + 1e-6) + 1e-9)) - floor(ia.bal / (50 * (1 + 1e-6) + 1e-9))) <= 1)", "nat < 5 AND bal >= 4950 AND EXISTS (SELECT 1 FROM ia y WHERE y.nat = ib.nat AND y.bal >= 4950 AND abs(floor(y.bal / (50 * (1 + 1e-6) + 1e-9)) - floor(ib.bal / (50 * (1 + 1e-6) + 1e-9))) <= 1)")))}
UNION ALL {_steps_sql("parts", "pa", "pb", (("centralized", "true", "true"), ("naive", f"{_AB} AND p_size <= 30 AND split_part(p_name, ' ', 2) = 'ring'", f"{_AB} AND p_size <= 30 AND p_retailprice <= 975 AND p_name IN ('red ring', 'blue ring')"), ("localized", f"{_AB} AND p_size <= 32 AND split_part(p_name, ' ', 2) = 'ring'", f"{_AB} AND p_size <= 32 AND p_retailprice <= 975"), ("semijoin", "k IN (SELECT l.k FROM l WHERE EXISTS (SELECT 1 FROM r WHERE r.b = l.b AND abs(r.z - l.z) <= 1))", "k IN (SELECT r.k FROM r WHERE EXISTS (SELECT 1 FROM l WHERE r.b = l.b AND abs(r.z - l.z) <= 1))")))})
SELECT workload, step, left_rows, right_rows, round((left_rows + right_rows) / max(left_rows + right_rows) OVER (PARTITION BY workload), 6)::DOUBLE AS ratio FROM s"""

#: The selections of the shipping comparison, by workload.
SHIPPED = {
    "customers": (wl.customers, (*BUILDING, Pred("bal", ">", 0.0))), "orders": (wl.orders_lines, wl.YEAR_STATUS), "documents": (wl.documents_labels, (Pred("lang", "=", "en"), Pred("quality", "=", 1))),
    "suppliers": (wl.suppliers_customers, (Pred("nat", "<", 5), Pred("bal", ">=", 5000.0))), "parts": (lambda s, d: wl.parts(s, d, ring=True), wl.PARTS_QUERY),
}


def shipped_sides(spark, d):
    """(workload, step, left, right) of what each plan ships."""
    for name, (make, preds) in SHIPPED.items():
        a, b, spec = make(spark, d)
        plan = localize(preds, spec)
        yield name, "centralized", *ej.sites(a, b, spec)
        yield name, "naive", *ej.sites(a, b, spec, bl.naive_plan(spec, preds))
        yield name, "localized", *ej.sites(a, b, spec, plan)
        yield name, "semijoin", *bl.semijoin_reduce(a, b, spec, plan, bands=True)


@query(_SHIP)
def shipping_ratio(spark, d):
    """Rows that each plan ships for every workload with a selection, and their share of the centralized plan's. The naive plan ships least and loses answers."""
    out = None
    for name, step, l, r in shipped_sides(spark, d):  # noqa: E741
        row = ms.shipped(l, r).groupBy().pivot("site", ["left", "right"]).agg(F.first("row_count")).select(F.lit(name).alias("workload"), F.lit(step).alias("step"), F.col("left").alias("left_rows"), F.col("right").alias("right_rows"))
        out = row if out is None else out.unionByName(row)
    total = F.col("left_rows") + F.col("right_rows")
    return out.withColumn("ratio", R6(total / F.max(total).over(Window.partitionBy("workload"))))


@query()
def shipping_plans(spark, d):
    """The cheapest way to bring each workload's localized relations together, from measured rows, bytes, keys and shares with a partner."""
    rows = []
    for name, (make, preds) in SHIPPED.items():
        a, b, spec = make(spark, d)
        s = ms.shipping_plan(a, b, spec, localize(preds, spec))
        rows.append((name, s.plan, float(s.cost)))
    return spark.createDataFrame(rows, "workload string, plan string, cost double")
