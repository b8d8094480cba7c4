"""Region, nation, customer, order and line as a forest of five trees; tables are co-occurrence counts plus one."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.logs import softmax
from ..infer.hierarchy import Level, beliefs, posterior_rows, upward
from ..sources.io import cut, read_table

STATUS, FLAG = ["F", "O", "P"], ["A", "N", "R"]
REGION_NATION = [[3.0, 1.0], [1.0, 3.0]]
PRIOR = [1.0, 1.0]


def _table(counted: DataFrame, rows: list, columns: list) -> list[list[float]]:
    """1 + count as a small dense table; counted has a, b, n and at most rows x columns rows."""
    held = {(r["a"], r["b"]): r["n"] for r in counted.collect()}
    return [[1.0 + held.get((a, b), 0) for b in columns] for a in rows]


def _number(column: str, values: list[str]):
    return (F.array_position(F.array(*[F.lit(v) for v in values]), F.col(column)) - 1).cast("int")


def forest_levels(spark: SparkSession, sf_dir: str) -> list[Level]:
    """Orders, customers and nations with their pair tables. Lines enter as counts per order, so no row per line is joined upwards.

    Orders with their lines' counts and their customer's segment are written once; the tables are counted from them."""
    line = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_returnflag", "l_linestatus")
    order = read_table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus")
    customer = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    nation = read_table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    segments = sorted(r[0] for r in customer.select("c_mktsegment").distinct().collect())  # a handful of names
    per_order = line.groupBy("l_orderkey").agg(
        *[F.sum((F.col("l_returnflag") == f).cast("bigint")).alias(f"all_{f}") for f in FLAG],
        *[F.sum(((F.col("l_returnflag") == f) & (F.col("l_linestatus") != "O")).cast("bigint")).alias(f"seen_{f}") for f in FLAG],
        F.sum((F.col("l_linestatus") == "O").cast("bigint")).alias("hidden"),
    )
    lined = order.join(per_order, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    lined = cut(lined.join(customer.select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"), "left"), "lined-orders")
    by_status = lined.groupBy(F.col("o_orderstatus").alias("a")).agg(*[F.sum(f"all_{f}").alias(f"n_{f}") for f in FLAG])
    flat = by_status.select("a", F.explode(F.array(*[F.struct(F.lit(f).alias("b"), F.coalesce(f"n_{f}", F.lit(0).cast("bigint")).alias("n")) for f in FLAG])).alias("x")).select("a", "x.b", "x.n")
    order_line = _table(flat, STATUS, FLAG)
    customer_order = _table(lined.where("c_mktsegment is not null").groupBy(F.col("c_mktsegment").alias("a"), F.col("o_orderstatus").alias("b")).agg(F.count("*").alias("n")), segments, STATUS)
    nation_customer = _table(customer.groupBy((F.col("c_nationkey") % 2).alias("a"), F.col("c_mktsegment").alias("b")).agg(F.count("*").alias("n")), [0, 1], segments)
    weight = []
    for row in order_line:
        seen = [F.coalesce(f"seen_{f}", F.lit(0).cast("bigint")) * math.log(x) for f, x in zip(FLAG, row, strict=True)]
        weight.append(seen[0] + seen[1] + seen[2] + F.coalesce("hidden", F.lit(0).cast("bigint")) * math.log(sum(row)))
    nothing = F.lit(None).cast("array<double>").alias("ll")
    orders = lined.select(F.col("o_orderkey").alias("key"), F.col("o_custkey").alias("parent"), F.when(F.col("o_orderkey") % 3 != 0, _number("o_orderstatus", STATUS)).alias("state"), F.array(*weight).alias("ll"))
    customers = customer.select(F.col("c_custkey").alias("key"), F.col("c_nationkey").cast("bigint").alias("parent"), F.when(F.col("c_custkey") % 4 != 0, _number("c_mktsegment", segments)).alias("state"), nothing)
    nations = nation.select(F.col("n_nationkey").cast("bigint").alias("key"), F.col("n_regionkey").cast("bigint").alias("parent"), F.lit(None).cast("int").alias("state"), nothing)
    return [Level(orders, customer_order), Level(customers, nation_customer), Level(nations, REGION_NATION)]


def forest(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    """Beliefs of regions, nations, customers and orders."""
    return beliefs(forest_levels(spark, sf_dir), PRIOR)


def hierarchy_upward(spark, sf_dir):
    """What each customer tells its nation after the upward sweep, over the nation's two states."""
    sent = upward(forest_levels(spark, sf_dir))[1]
    return sent.select(F.col("key").alias("c_custkey"), F.posexplode(softmax(F.col("up"))).alias("state", "p")).select("c_custkey", "state", F.round("p", 6).alias("p"))


def hierarchy_region(spark, sf_dir):
    return posterior_rows(forest(spark, sf_dir)[0], "r_regionkey")


def hierarchy_nation(spark, sf_dir):
    return posterior_rows(forest(spark, sf_dir)[1], "n_nationkey")


def hierarchy_customer(spark, sf_dir):
    return posterior_rows(forest(spark, sf_dir)[2], "c_custkey")


def hierarchy_order_status(spark, sf_dir):
    return posterior_rows(forest(spark, sf_dir)[3], "o_orderkey")


def hierarchy_loglik(spark, sf_dir):
    return forest(spark, sf_dir)[0].select(F.col("key").alias("r_regionkey"), F.round("loglik", 3).alias("loglik"))


def posterior_rollup(spark, sf_dir):
    """Mean posterior of a hidden customer's first segment, by nation, region and over all."""
    nation = read_table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    customer = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    first = hierarchy_customer(spark, sf_dir).where("state = 0")
    joined = first.join(customer, "c_custkey").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.rollup("n_regionkey", "n_nationkey").agg(F.round(F.avg("p"), 4).alias("mean_p"), F.count("*").alias("n_customers"))


_BASE = """
WITH RECURSIVE ol AS (
  SELECT s.s AS s, f.f AS f, 1.0 + count(l_orderkey) AS w
  FROM (VALUES ('F'), ('O'), ('P')) s(s) CROSS JOIN (VALUES ('A'), ('N'), ('R')) f(f)
  LEFT JOIN (SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey) j ON j.o_orderstatus = s.s AND j.l_returnflag = f.f GROUP BY ALL
), segs AS (SELECT DISTINCT c_mktsegment AS seg FROM customer), co AS (
  SELECT seg, s.s AS s, 1.0 + count(o_orderkey) AS w FROM segs CROSS JOIN (VALUES ('F'), ('O'), ('P')) s(s)
  LEFT JOIN (SELECT * FROM orders JOIN customer ON o_custkey = c_custkey) j ON j.c_mktsegment = seg AND j.o_orderstatus = s.s GROUP BY ALL
), nc AS (
  SELECT n.n AS n, seg, 1.0 + count(c_custkey) AS w FROM (VALUES (0), (1)) n(n) CROSS JOIN segs LEFT JOIN customer ON c_mktsegment = seg AND c_nationkey % 2 = n.n GROUP BY ALL
), rn(r, n, w) AS (VALUES (0, 0, 3.0), (0, 1, 1.0), (1, 0, 1.0), (1, 1, 3.0)),
line AS (
  SELECT l_orderkey, s, sum(ln(CASE WHEN l_linestatus = 'O' THEN t.total ELSE ol.w END)) AS ll
  FROM lineitem JOIN ol ON ol.f = l_returnflag JOIN (SELECT s AS ts, sum(w) AS total FROM ol GROUP BY s) t ON t.ts = ol.s GROUP BY l_orderkey, s
), ord AS (
  SELECT o_orderkey, o_custkey, s.s AS s, coalesce(ll, 0.0) AS ll, o_orderkey % 3 = 0 AS hidden
  FROM orders CROSS JOIN (VALUES ('F'), ('O'), ('P')) s(s) LEFT JOIN line ON l_orderkey = o_orderkey AND line.s = s.s
  WHERE o_orderkey % 3 = 0 OR o_orderstatus = s.s
), ordup AS (
  SELECT o_orderkey, o_custkey, seg, max(ll) + 0.0 AS top, ln(sum(co.w * exp(ll - m))) + max(m) AS up
  FROM (SELECT *, max(ll) OVER (PARTITION BY o_orderkey) AS m FROM ord) ord JOIN co ON co.s = ord.s GROUP BY o_orderkey, o_custkey, seg
), cust AS (
  SELECT c_custkey, c_nationkey, segs.seg AS seg, coalesce(l.ll, 0.0) AS ll, c_custkey % 4 = 0 AS hidden
  FROM customer CROSS JOIN segs LEFT JOIN (SELECT o_custkey, seg, sum(up) AS ll FROM ordup GROUP BY o_custkey, seg) l ON l.o_custkey = c_custkey AND l.seg = segs.seg
  WHERE c_custkey % 4 = 0 OR c_mktsegment = segs.seg
), custup AS (
  SELECT c_custkey, c_nationkey, n, ln(sum(nc.w * exp(ll - m))) + max(m) AS up
  FROM (SELECT *, max(ll) OVER (PARTITION BY c_custkey) AS m FROM cust) c JOIN nc ON nc.seg = c.seg GROUP BY c_custkey, c_nationkey, n
), nat AS (
  SELECT n_nationkey, n_regionkey, n.n AS n, coalesce(l.ll, 0.0) AS ll
  FROM nation CROSS JOIN (VALUES (0), (1)) n(n) LEFT JOIN (SELECT c_nationkey, n, sum(up) AS ll FROM custup GROUP BY c_nationkey, n) l ON l.c_nationkey = n_nationkey AND l.n = n.n
), natup AS (
  SELECT n_nationkey, n_regionkey, r, ln(sum(rn.w * exp(ll - m))) + max(m) AS up
  FROM (SELECT *, max(ll) OVER (PARTITION BY n_nationkey) AS m FROM nat) x JOIN rn ON rn.n = x.n GROUP BY n_nationkey, n_regionkey, r
), reg AS (SELECT n_regionkey AS r_regionkey, r, sum(up) AS b FROM natup GROUP BY n_regionkey, r),
natb AS (
  SELECT x.n_nationkey, x.n, x.ll + ln(sum(rn.w * exp(g - gm))) + max(gm) AS b FROM nat x
  JOIN (SELECT n_nationkey, natup.r AS r, b - up AS g, max(b - up) OVER (PARTITION BY n_nationkey) AS gm FROM natup JOIN reg ON r_regionkey = n_regionkey AND reg.r = natup.r) u ON u.n_nationkey = x.n_nationkey
  JOIN rn ON rn.r = u.r AND rn.n = x.n GROUP BY x.n_nationkey, x.n, x.ll
), custb AS (
  SELECT x.c_custkey, x.seg, x.hidden, x.ll + ln(sum(nc.w * exp(g - gm))) + max(gm) AS b FROM cust x
  JOIN (SELECT c_custkey, custup.n AS n, b - up AS g, max(b - up) OVER (PARTITION BY c_custkey) AS gm FROM custup JOIN natb ON natb.n_nationkey = custup.c_nationkey AND natb.n = custup.n) u ON u.c_custkey = x.c_custkey
  JOIN nc ON nc.n = u.n AND nc.seg = x.seg GROUP BY x.c_custkey, x.seg, x.hidden, x.ll
), ordb AS (
  SELECT x.o_orderkey, x.s, x.hidden, x.ll + ln(sum(co.w * exp(g - gm))) + max(gm) AS b FROM ord x
  JOIN (SELECT o_orderkey, ordup.seg AS seg, b - up AS g, max(b - up) OVER (PARTITION BY o_orderkey) AS gm FROM ordup JOIN custb ON custb.c_custkey = ordup.o_custkey AND custb.seg = ordup.seg) u ON u.o_orderkey = x.o_orderkey
  JOIN co ON co.seg = u.seg AND co.s = x.s GROUP BY x.o_orderkey, x.s, x.hidden, x.ll
)
"""


def _posterior(table: str, key: str, key_type: str, state: str, where: str = "true") -> str:
    return f"""{_BASE}
SELECT {key}::{key_type} AS {key}, ({state})::INTEGER AS state, round(exp(b - m) / sum(exp(b - m)) OVER (PARTITION BY {key}), 6) AS p
FROM (SELECT *, max(b) OVER (PARTITION BY {key}) AS m FROM {table} WHERE {where})"""


SEG = "(SELECT count(*) FROM segs WHERE segs.seg < t.seg)"
_CUSTOMER = _posterior("(SELECT t.*, " + SEG + " AS k FROM custb t)", "c_custkey", "BIGINT", "k", "hidden")

ORACLES = {
    "hierarchy_upward": _BASE + "SELECT c_custkey::BIGINT AS c_custkey, n::INTEGER AS state, round(exp(up - m) / sum(exp(up - m)) OVER (PARTITION BY c_custkey), 6) AS p FROM (SELECT *, max(up) OVER (PARTITION BY c_custkey) AS m FROM custup)",
    "hierarchy_region": _posterior("reg", "r_regionkey", "BIGINT", "r"),
    "hierarchy_nation": _posterior("natb", "n_nationkey", "BIGINT", "n"),
    "hierarchy_customer": _CUSTOMER,
    "hierarchy_order_status": _posterior("ordb", "o_orderkey", "BIGINT", "CASE s WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END", "hidden"),
    "hierarchy_loglik": _BASE + "SELECT r_regionkey::BIGINT AS r_regionkey, round(ln(sum(exp(b - m))) + max(m), 3) AS loglik FROM (SELECT *, max(b) OVER (PARTITION BY r_regionkey) AS m FROM reg) GROUP BY r_regionkey",
    "posterior_rollup": f"""SELECT n_regionkey, n_nationkey, round(avg(p), 4) AS mean_p, count(*)::BIGINT AS n_customers
FROM ({_CUSTOMER}) q JOIN customer USING (c_custkey) JOIN nation ON c_nationkey = n_nationkey WHERE state = 0 GROUP BY ROLLUP (n_regionkey, n_nationkey)""",
}

QUERIES = {f.__name__: f for f in (hierarchy_upward, hierarchy_region, hierarchy_nation, hierarchy_customer, hierarchy_order_status, hierarchy_loglik, posterior_rollup)}
