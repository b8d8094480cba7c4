"""Inference on the given tables: event chains, conversations, documents, embeddings, pages, parity codes, parts, suppliers."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.logs import through
from ..graph.structure import leaves
from ..infer.chain import bp_chain, bp_contract
from ..infer.evidence import absorb_evidence
from ..infer.grouped import bp_grouped
from ..infer.hierarchy import Level, beliefs, posterior_rows
from ..infer.loopy import bp_loopy, trace_frame
from ..infer.star import bp_star
from ..infer.wavefront import posterior
from ..model.graph import FactorGraph, build_graph
from ..model.tables import entropy
from ..sources.io import cut, read_table

EVENT_TRANSITION = [[8.0, 2.0], [3.0, 7.0]]
EVENT_EMISSION = {"click": (5, 2), "error": (1, 4), "purchase": (2, 4), "signup": (1, 3), "view": (5, 2)}
TURN_TRANSITION = [[7.0, 3.0], [3.0, 7.0]]
ROLES = {"assistant": 0, "system": 1, "user": 2}


def event_emissions(events: DataFrame) -> DataFrame:
    """user_id, ts, event_id, emission: the type's weights times those of a value below 50 or not."""
    kind = lambda s: sum((F.when(F.col("event_type") == k, F.lit(float(w[s]))).otherwise(0.0) for k, w in EVENT_EMISSION.items()), F.lit(0.0))
    low = F.col("value") < 50
    return events.select("user_id", "ts", "event_id", F.array(kind(0) * F.when(low, 3.0).otherwise(1.0), kind(1) * F.when(low, 1.0).otherwise(3.0)).alias("emission"))


def event_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read_table(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type", "value")
    return bp_chain(event_emissions(events), "user_id", "ts", "emission", [1.0, 1.0], EVENT_TRANSITION, "event_id")


def events_filter(spark, sf_dir):
    return event_chains(spark, sf_dir).select("event_id", F.round(F.get("filtered", F.lit(1)), 6).alias("p1"))


def events_smooth(spark, sf_dir):
    return event_chains(spark, sf_dir).select("event_id", F.round(F.get("smoothed", F.lit(1)), 6).alias("p1"))


def events_loglik(spark, sf_dir):
    return event_chains(spark, sf_dir).groupBy("user_id").agg(F.round(F.max("loglik"), 4).alias("loglik"), F.count("*").alias("n_events"))


def events_contract(spark, sf_dir):
    """The same smoothed states by chain contraction: rounds of pair products in place of a pass along each chain."""
    from pyspark.sql import Window

    rows = event_emissions(read_table(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type", "value"))
    rows = rows.withColumn("pos", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")) - 1)
    step = lambda i: F.array(*[F.when(F.col("pos") == 0, 1.0).otherwise(EVENT_TRANSITION[i][j]) * F.get("emission", F.lit(j)) for j in range(2)])
    steps = rows.select(F.col("user_id").alias("key"), "pos", F.array(step(0), step(1)).alias("m"), "event_id")
    return bp_contract(steps, 2, ("event_id",)).select("event_id", F.round(F.get("p", F.lit(1)), 6).alias("p1"))


def conversation_smooth(spark, sf_dir):
    rows = read_table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text")
    bucket = F.when(F.char_length("text") < 200, 0).when(F.char_length("text") < 800, 1).otherwise(2)
    role = F.lit(0)
    for name, k in ROLES.items():
        role = F.when(F.col("role") == name, k).otherwise(role)
    e = rows.select("conv_id", "turn", F.col("turn").alias("ord"), F.array((1 + role).cast("double"), (1 + bucket + role).cast("double")).alias("emission"))
    out = bp_chain(e, "conv_id", "ord", "emission", [1.0, 1.0], TURN_TRANSITION, "turn")
    return out.select("conv_id", "turn", F.round(F.get("smoothed", F.lit(1)), 6).alias("p1"))


def _n_chars_bucket():
    return F.when(F.col("n_chars") < 500, "short").when(F.col("n_chars") < 2000, "middle").otherwise("long")


def doc_quality_posterior(spark, sf_dir):
    """Quality of unlabelled documents given language, source and length; tables are counts plus one, normalised per class."""
    docs = read_table(spark, sf_dir, "documents", "doc_id", "lang", "source", "n_chars")
    labels = read_table(spark, sf_dir, "labels", "doc_id", "quality")
    features = docs.select("doc_id", F.explode(F.create_map(F.lit("lang"), "lang", F.lit("source"), "source", F.lit("length"), _n_chars_bucket())).alias("feature", "value"))
    known = features.join(labels.withColumnRenamed("quality", "class"), "doc_id")
    classes = labels.select(F.col("quality").alias("class")).distinct()
    pairs = features.select("feature", "value").distinct().crossJoin(F.broadcast(classes))  # two classes
    counted = pairs.join(known.groupBy("feature", "value", "class").agg(F.count("*").alias("n")), ["feature", "value", "class"], "left").withColumn("w", 1.0 + F.coalesce("n", F.lit(0)))
    total = counted.groupBy("feature", "class").agg(F.sum("w").alias("total"))
    tables = counted.join(total, ["feature", "class"]).select("feature", "value", "class", (F.col("w") / F.col("total")).alias("weight"))
    prior = labels.groupBy(F.col("quality").alias("class")).agg((1.0 + F.count("*")).alias("weight"))
    open_ = features.join(labels.select("doc_id"), "doc_id", "left_anti")
    return bp_star(open_, tables, prior, ["doc_id"]).where("class = 1").select("doc_id", F.round("p", 6).alias("p"))


def embedding_posterior(spark, sf_dir):
    """Class of each vector from the signs of its 64 dimensions: counts per class, dimension and sign."""
    rows = read_table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label")
    features = rows.select("vec_id", "label", F.posexplode("embedding").alias("dim", "x")).select("vec_id", "label", F.col("dim").cast("string").alias("feature"), (F.col("x") > 0).cast("string").alias("value"))
    classes = rows.select(F.col("label").alias("class")).distinct()
    pairs = features.select("feature", "value").distinct().crossJoin(F.broadcast(classes))  # ten classes
    counted = pairs.join(features.groupBy("feature", "value", F.col("label").alias("class")).agg(F.count("*").alias("n")), ["feature", "value", "class"], "left").withColumn("w", 1.0 + F.coalesce("n", F.lit(0)))
    total = counted.groupBy("feature", "class").agg(F.sum("w").alias("total"))
    tables = counted.join(total, ["feature", "class"]).select("feature", "value", "class", (F.col("w") / F.col("total")).alias("weight"))
    prior = rows.groupBy(F.col("label").alias("class")).agg((1.0 + F.count("*")).alias("weight"))
    return bp_star(features.drop("label"), tables, prior, ["vec_id"])


def embedding_class_posterior(spark, sf_dir):
    return embedding_posterior(spark, sf_dir).select("vec_id", "class", F.round("p", 6).alias("p"))


def embedding_confusion(spark, sf_dir):
    best = embedding_posterior(spark, sf_dir).groupBy("vec_id").agg(F.max_by("class", F.struct(F.round("p", 9), -F.col("class"))).alias("predicted"))
    labels = read_table(spark, sf_dir, "embeddings", "vec_id", "label")
    return best.join(labels, "vec_id").groupBy("label", "predicted").agg(F.count("*").alias("n"))


PAIR = [[4.0, 1.0], [1.0, 4.0]]
BRAND_PAIR = [[3.0, 1.0], [1.0, 3.0]]


def _two_levels(leaf: DataFrame, key: str, pair: list[list[float]]) -> DataFrame:
    """leaf: top, mid, w0, w1 -> posterior of each top: leaves hang on (top, mid), those on top; pair tables on both edges."""
    log = leaf.select("top", "mid", through(pair, F.array(F.log("w0"), F.log("w1"))).alias("up"))
    mids = log.groupBy("top", "mid").agg(F.array(F.sum(F.get("up", F.lit(0))), F.sum(F.get("up", F.lit(1)))).alias("ll"))
    level = Level(mids.select(F.concat_ws("|", "top", "mid").alias("key"), F.col("top").alias("parent"), F.lit(None).cast("int").alias("state"), "ll"), pair)
    return posterior_rows(beliefs([level], [1.0, 1.0])[0], key)


def page_site_posterior(spark, sf_dir):
    """Latent state of each host from its pages' length and link count."""
    pages = read_table(spark, sf_dir, "pages", "page_id", "url", "html")
    host, path = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1), F.regexp_extract("url", r"^[a-z]+://[^/]+/([^/]*)", 1)
    n_links = F.regexp_count("html", F.lit("<a "))
    size = F.when(F.char_length("html") < 2000, 0).when(F.char_length("html") < 8000, 1).otherwise(2)
    links = F.when(n_links < 3, 0).when(n_links < 10, 1).otherwise(2)
    return _two_levels(pages.select(host.alias("top"), path.alias("mid"), (1.0 + size).alias("w0"), (1.0 + links).alias("w1")), "host", PAIR)


def brand_tree_marginals(spark, sf_dir):
    part = read_table(spark, sf_dir, "part", "p_brand", "p_type", "p_size")
    b = F.least(F.floor(F.col("p_size") / 10), F.lit(4))
    return _two_levels(part.select(F.col("p_brand").alias("top"), F.col("p_type").alias("mid"), (5.0 - b).alias("w0"), (1.0 + b).alias("w1")), "p_brand", BRAND_PAIR)


def uncertain_topk(spark, sf_dir):
    """The ten brands of highest posterior entropy."""
    rows = brand_tree_marginals(spark, sf_dir)
    return rows.groupBy("p_brand").agg(F.round(F.sum(entropy(F.col("p"))), 4).alias("entropy")).orderBy(F.desc("entropy"), "p_brand").limit(10)


def map_state(spark, sf_dir):
    """Most likely latent state per brand."""
    return brand_tree_marginals(spark, sf_dir).groupBy("p_brand").agg(F.max_by("state", F.struct("p", -F.col("state"))).alias("state"))


DIGITS = 32


def parity_bits(spark, sf_dir) -> DataFrame:
    """item_id, digit, i, bit, seen: bits of all hex digits of each item's MD5 with an even-parity bit per digit, some flipped."""
    items = read_table(spark, sf_dir, "benchmark", "item_id", "text")
    digits = items.select("item_id", F.posexplode(F.transform(F.sequence(F.lit(1), F.lit(DIGITS)), lambda k: F.conv(F.substring(F.md5("text"), k, F.lit(1)), 16, 10).cast("int"))).alias("digit", "v"))
    bits = digits.select("item_id", "digit", F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(4)), lambda i: F.when(i < 4, F.call_function("div", F.col("v"), F.pow(F.lit(2), i).cast("int")).cast("int") % 2).otherwise(F.bit_count("v") % 2))).alias("i", "bit"))
    return bits.withColumn("seen", F.when((F.col("digit") * 5 + F.col("i") + F.col("item_id")) % 7 == 3, 1 - F.col("bit")).otherwise(F.col("bit")))


def parity_decode(spark, sf_dir):
    """Errors before and after decoding. Messages in closed form: with t = 1 - 2p, the others' parity is odd with
    probability (1 - product of the others' t) / 2."""
    sent = parity_bits(spark, sf_dir).withColumn("t", F.when(F.col("seen") == 1, -0.8).otherwise(0.8))
    whole = sent.groupBy("item_id", "digit").agg(F.product("t").alias("all"))
    odd = (1 - F.col("all") / F.col("t")) / 2
    p = (1 - F.col("t")) / 2
    q = sent.join(whole, ["item_id", "digit"]).withColumn("p1", p * odd / (p * odd + (1 - p) * (1 - odd)))
    return q.groupBy("item_id").agg(F.sum((F.col("seen") != F.col("bit")).cast("bigint")).alias("errors_before"), F.sum(((F.col("p1") > 0.5).cast("int") != F.col("bit")).cast("bigint")).alias("errors_after"), F.round(F.sum("p1"), 4).alias("sum_p1"))


def parity_marginals(spark, sf_dir):
    """The same by the engine: a graph per digit, with a sparse parity table of degree 5 (16 of 32 cells) and a noisy reading per bit."""
    bits = parity_bits(spark, sf_dir).withColumn("graph_id", F.col("item_id").cast("bigint") * DIGITS + F.col("digit")).withColumn("var_id", F.col("i").cast("bigint"))
    variables = bits.select("graph_id", "var_id", F.lit(2).alias("card"))
    graphs = bits.select("graph_id").distinct()
    parity = F.lit(100).cast("bigint").alias("factor_id")
    scopes = graphs.select("graph_id", parity, F.array(*[F.lit(k).cast("bigint") for k in range(5)]).alias("scope")).unionByName(bits.select("graph_id", F.col("var_id").alias("factor_id"), F.array("var_id").alias("scope")))
    even = F.explode(F.array(*[F.lit(c).cast("bigint") for c in range(32) if c.bit_count() % 2 == 0])).alias("cell")
    seen = F.posexplode(F.when(F.col("seen") == 1, F.array(F.lit(0.1), F.lit(0.9))).otherwise(F.array(F.lit(0.9), F.lit(0.1)))).alias("cell", "value")
    cells = graphs.select("graph_id", parity, even).withColumn("value", F.lit(1.0)).unionByName(bits.select("graph_id", F.col("var_id").alias("factor_id"), seen).withColumn("cell", F.col("cell").cast("bigint")))
    out = bp_grouped(build_graph(variables, scopes, cells)).where("kind = 'V' and state = 1")
    return out.select((F.expr(f"graph_id div {DIGITS}")).alias("item_id"), (F.col("graph_id") % DIGITS).alias("digit"), F.col("id").alias("i"), F.round("p", 6).alias("p1"))


def supplier_nation_graph(spark, sf_dir) -> FactorGraph:
    """Suppliers and customer nations linked by the lines between them: a cyclic pairwise graph."""
    line = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey")
    order = read_table(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    customer = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    pairs = line.join(order, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).groupBy("l_suppkey", "c_nationkey").agg(F.count("*").alias("n"))
    pairs = cut(pairs, "supplier-nation-pairs")
    supplier = read_table(spark, sf_dir, "supplier", "s_suppkey", "s_acctbal")
    nation = read_table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    gid = F.lit(0).cast("bigint").alias("graph_id")
    s_id, n_id = F.col("s_suppkey") + 1000, F.col("n_nationkey").cast("bigint")
    variables = supplier.select(gid, s_id.alias("var_id"), F.lit(2).alias("card")).unionByName(nation.select(gid, n_id.alias("var_id"), F.lit(2).alias("card")))
    pair_id = (F.lit(1_000_000) + F.col("l_suppkey") * 1000 + F.col("c_nationkey")).cast("bigint")
    linked = pairs.select(gid, pair_id.alias("factor_id"), F.array(F.col("l_suppkey") + 1000, F.col("c_nationkey").cast("bigint")).alias("scope"), (F.col("n") % 3).alias("k"))
    unary_s = supplier.select(gid, s_id.alias("factor_id"), F.array(s_id).alias("scope"), (F.col("s_acctbal") >= 0).alias("first"))
    unary_n = nation.select(gid, n_id.alias("factor_id"), F.array(n_id).alias("scope"), (F.col("n_regionkey") % 2 == 0).alias("first"))
    unary = unary_s.unionByName(unary_n)
    scopes = linked.select("graph_id", "factor_id", "scope").unionByName(unary.select("graph_id", "factor_id", "scope"))
    cell = lambda vs: F.posexplode(F.array(*[v.cast("double") for v in vs])).alias("cell", "value")
    one = F.lit(1.0)
    cells = linked.select("graph_id", "factor_id", cell([F.col("k") + 2, one, one, F.col("k") + 2])).unionByName(unary.select("graph_id", "factor_id", cell([F.when(F.col("first"), 2).otherwise(1), F.when(F.col("first"), 1).otherwise(2)])))
    return build_graph(variables, scopes, cells.withColumn("cell", F.col("cell").cast("bigint")))


def tree_supplier_nation(spark, sf_dir):
    """Exact posteriors on a tree inside the cyclic graph: all links of the first supplier, and each other supplier's smallest."""
    g = supplier_nation_graph(spark, sf_dir)
    linked = g.factors.where(F.size("scope") == 2).select("graph_id", "factor_id", F.get("scope", F.lit(0)).alias("s"), F.get("scope", F.lit(1)).alias("n"))
    least = linked.groupBy("s").agg(F.min("n").alias("least"))
    inside = linked.join(least, "s").where("s = 1000 or n = least").select("graph_id", "factor_id")
    inside = inside.unionByName(g.factors.where(F.size("scope") == 1).select("graph_id", "factor_id"))
    only = lambda df: df.join(inside, ["graph_id", "factor_id"], "left_semi")
    out = posterior(FactorGraph(g.variables, only(g.factors), only(g.edges), only(g.cells)))[0]
    return out.where("state = 1").select("var_id", F.round("p", 6).alias("p"))


def loopy_supplier_nation_3it(spark, sf_dir):
    out = bp_loopy(supplier_nation_graph(spark, sf_dir), tol=0.0, max_iter=3)
    return out.marginals.where("state = 1").select("var_id", F.round("p", 6).alias("p"))


def loopy_trace(spark, sf_dir):
    """Largest message change per round of damped propagation."""
    return trace_frame(bp_loopy(supplier_nation_graph(spark, sf_dir), tol=1e-3, max_iter=8, damping=0.3), spark)


def leaf_nodes(spark, sf_dir):
    """Nodes of the suppliers' and nations' graph with one neighbour: unary factors, and variables without a link."""
    return leaves(supplier_nation_graph(spark, sf_dir)).select("kind", "id")


def evidence_slice_counts(spark, sf_dir):
    """Cells that are left per link of a supplier and a nation when all nations' states are observed and sliced out."""
    g = supplier_nation_graph(spark, sf_dir)
    pair = g.factors.where(F.size("scope") == 2)
    only = lambda df: df.join(pair.select("graph_id", "factor_id"), ["graph_id", "factor_id"], "left_semi")
    seen = read_table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey").select(F.lit(0).cast("bigint").alias("graph_id"), F.col("n_nationkey").cast("bigint").alias("var_id"), (F.col("n_regionkey") % 2).cast("int").alias("state"))
    cells = absorb_evidence(FactorGraph(g.variables, pair, only(g.edges), only(g.cells)), seen, "slice").cells
    return cells.groupBy("factor_id").agg(F.count("*").alias("n_cells"), F.sum("value").cast("bigint").alias("total"))


def bucket_range_join(spark, sf_dir):
    """Order amounts to buckets of a table of edges."""
    edges = spark.createDataFrame([(0, 0.0, 50_000.0), (1, 50_000.0, 150_000.0), (2, 150_000.0, 300_000.0), (3, 300_000.0, 1e18)], "bucket int, low double, high double")
    orders = read_table(spark, sf_dir, "orders", "o_totalprice")
    return orders.join(F.broadcast(edges), (F.col("o_totalprice") >= F.col("low")) & (F.col("o_totalprice") < F.col("high"))).groupBy("bucket").agg(F.count("*").alias("n_orders"))


def asof_state(spark, sf_dir):
    """Per user the latest filtered state at noon of a day, if any: an as-of lookup by max_by."""
    rows = read_table(spark, sf_dir, "events", "event_id", "user_id", "ts")
    noon = F.date_trunc("day", F.col("ts").cast("timestamp")) + F.expr("interval 12 hours")
    before = rows.withColumn("day", F.date_trunc("day", F.col("ts").cast("timestamp"))).where(F.col("ts").cast("timestamp") <= noon)
    return before.groupBy("user_id", F.date_format("day", "yyyy-MM-dd").alias("day")).agg(F.max_by("event_id", F.struct("ts", "event_id")).alias("event_id"))


def frontier_semi(spark, sf_dir):
    """Orders on the frontier of hidden customers, per status."""
    order = read_table(spark, sf_dir, "orders", "o_custkey", "o_orderstatus")
    hidden = read_table(spark, sf_dir, "customer", "c_custkey").where("c_custkey % 4 = 0")
    return order.join(hidden, F.col("o_custkey") == F.col("c_custkey"), "left_semi").groupBy("o_orderstatus").agg(F.count("*").alias("n_orders"))


def domain_anti(spark, sf_dir):
    """Orders without lines: leaves of the forest."""
    order = read_table(spark, sf_dir, "orders", "o_orderkey")
    return order.join(read_table(spark, sf_dir, "lineitem", "l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").agg(F.count("*").alias("n_leaf_orders"))


def scope_intersect(spark, sf_dir):
    """Nations that have both suppliers and customers."""
    s = read_table(spark, sf_dir, "supplier", "s_nationkey").select(F.col("s_nationkey").alias("nation"))
    return s.intersect(read_table(spark, sf_dir, "customer", "c_nationkey").select(F.col("c_nationkey").alias("nation"))).select("nation")


QUERIES = {f.__name__: f for f in (
    events_filter, events_smooth, events_loglik, events_contract, conversation_smooth, doc_quality_posterior, embedding_class_posterior, embedding_confusion, page_site_posterior,
    brand_tree_marginals, uncertain_topk, map_state, parity_decode, parity_marginals, tree_supplier_nation, loopy_supplier_nation_3it, loopy_trace, leaf_nodes, evidence_slice_counts, bucket_range_join, asof_state, frontier_semi, domain_anti, scope_intersect,
)}


def _chain_sql(rows: str, key: str, t: list[list[float]]) -> str:
    """Filtered (f1) and smoothed (s1) by two recursive passes over rows (key, n, id columns, e0, e1)."""
    return f"""WITH RECURSIVE e AS ({rows}), fwd AS (
  SELECT {key}, n, e0 / (e0 + e1) AS f0, e1 / (e0 + e1) AS f1, ln(e0 + e1) AS ll FROM e WHERE n = 1
  UNION ALL
  SELECT {key}, n, a / (a + b), b / (a + b), ll + ln(a + b) FROM (
    SELECT e.{key}, e.n, (f0 * {t[0][0]} + f1 * {t[1][0]}) * e0 AS a, (f0 * {t[0][1]} + f1 * {t[1][1]}) * e1 AS b, ll FROM fwd JOIN e ON e.{key} = fwd.{key} AND e.n = fwd.n + 1)
), last AS (SELECT {key}, max(n) AS n FROM e GROUP BY {key}), bwd AS (
  SELECT {key}, n, 0.5::DOUBLE AS b0, 0.5::DOUBLE AS b1 FROM last
  UNION ALL
  SELECT {key}, n - 1, a / (a + b), b / (a + b) FROM (
    SELECT e.{key}, e.n, {t[0][0]} * e0 * b0 + {t[0][1]} * e1 * b1 AS a, {t[1][0]} * e0 * b0 + {t[1][1]} * e1 * b1 AS b FROM bwd JOIN e ON e.{key} = bwd.{key} AND e.n = bwd.n WHERE e.n > 1)
), post AS (SELECT e.*, f1, ll, f1 * b1 / (f0 * b0 + f1 * b1) AS s1 FROM e JOIN fwd USING ({key}, n) JOIN bwd USING ({key}, n))
"""


def _case(values: dict[str, tuple], s: int) -> str:
    return "CASE event_type " + " ".join(f"WHEN '{k}' THEN {float(w[s])}" for k, w in values.items()) + " ELSE 0.0 END"


_EVENTS = _chain_sql(
    f"SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n, ({_case(EVENT_EMISSION, 0)} * CASE WHEN value < 50 THEN 3.0 ELSE 1.0 END)::DOUBLE AS e0, ({_case(EVENT_EMISSION, 1)} * CASE WHEN value < 50 THEN 1.0 ELSE 3.0 END)::DOUBLE AS e1 FROM events",
    "user_id",
    EVENT_TRANSITION,
)
_TURNS = _chain_sql(
    "SELECT conv_id, turn, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS n, (1 + r)::DOUBLE AS e0, (1 + b + r)::DOUBLE AS e1 FROM (SELECT *, CASE role WHEN 'assistant' THEN 0 WHEN 'system' THEN 1 WHEN 'user' THEN 2 ELSE 0 END AS r, CASE WHEN length(text) < 200 THEN 0 WHEN length(text) < 800 THEN 1 ELSE 2 END AS b FROM conversations)",
    "conv_id",
    TURN_TRANSITION,
)


def _star_sql(features: str, classes: str, key: str, open_: str) -> str:
    return f"""WITH feats AS ({features}), known AS ({classes}), pairs AS (SELECT DISTINCT feature, value FROM feats),
tab AS (
  SELECT p.feature, p.value, c.class, 1.0 + count(x.class) AS w FROM pairs p CROSS JOIN (SELECT DISTINCT class FROM known) c
  LEFT JOIN (SELECT f.feature, f.value, k.class FROM feats f JOIN known k USING ({key})) x ON x.feature = p.feature AND x.value = p.value AND x.class = c.class GROUP BY ALL
), norm AS (SELECT feature, value, class, ln(w / sum(w) OVER (PARTITION BY feature, class)) AS lw FROM tab),
prior AS (SELECT class, ln(1.0 + count(*)) AS lp FROM known GROUP BY class),
s AS (SELECT {key}, n.class, sum(lw) + max(lp) AS s FROM feats f JOIN norm n USING (feature, value) JOIN prior USING (class) WHERE {open_} GROUP BY ALL),
post AS (SELECT {key}, class, exp(s - max(s) OVER (PARTITION BY {key})) AS e FROM s), p AS (SELECT {key}, class, e / sum(e) OVER (PARTITION BY {key}) AS p FROM post)
"""


_DOCS = _star_sql(
    "SELECT doc_id, 'lang' AS feature, lang AS value FROM documents UNION ALL SELECT doc_id, 'source', source FROM documents UNION ALL SELECT doc_id, 'length', CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 2000 THEN 'middle' ELSE 'long' END FROM documents",
    "SELECT doc_id, quality AS class FROM labels", "doc_id", "doc_id NOT IN (SELECT doc_id FROM labels)",
)
_VECS = _star_sql("SELECT vec_id, k AS feature, embedding[k] > 0 AS value FROM embeddings, generate_series(1, 64) g(k)", "SELECT vec_id, label AS class FROM embeddings", "vec_id", "true")


def _two_sql(rows: str, key: str, pair: list[list[float]]) -> str:
    (a, b), (c, d) = pair
    return f"""WITH leaf AS ({rows}), mids AS (
  SELECT top, mid, sum(ln({a} * w0 + {b} * w1)) AS m0, sum(ln({c} * w0 + {d} * w1)) AS m1 FROM leaf GROUP BY top, mid
), up AS (SELECT top, sum(greatest(m0, m1) + ln({a} * exp(m0 - greatest(m0, m1)) + {b} * exp(m1 - greatest(m0, m1)))) AS u0, sum(greatest(m0, m1) + ln({c} * exp(m0 - greatest(m0, m1)) + {d} * exp(m1 - greatest(m0, m1)))) AS u1 FROM mids GROUP BY top
), post AS (SELECT top AS {key}, s::INTEGER AS state, round(CASE s WHEN 0 THEN 1 / (1 + exp(u1 - u0)) ELSE 1 / (1 + exp(u0 - u1)) END, 6) AS p FROM up, (VALUES (0), (1)) t(s))
"""


_PAGES = _two_sql(
    r"SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS top, regexp_extract(url, '^[a-z]+://[^/]+/([^/]*)', 1) AS mid, 1.0 + CASE WHEN length(html) < 2000 THEN 0 WHEN length(html) < 8000 THEN 1 ELSE 2 END AS w0, 1.0 + CASE WHEN n < 3 THEN 0 WHEN n < 10 THEN 1 ELSE 2 END AS w1 FROM (SELECT *, len(regexp_extract_all(html, '<a ')) AS n FROM pages)",
    "host", PAIR,
)
_BRANDS = _two_sql("SELECT p_brand AS top, p_type AS mid, 5.0 - least(p_size // 10, 4) AS w0, 1.0 + least(p_size // 10, 4) AS w1 FROM part", "p_brand", BRAND_PAIR)

_LOOPY = """WITH pr AS (SELECT l_suppkey + 1000 AS s, c_nationkey::BIGINT AS n, 2.0 + count(*) % 3 AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY ALL),
un AS (SELECT s_suppkey + 1000 AS v, CASE WHEN s_acctbal >= 0 THEN 1.0 / 3 ELSE 2.0 / 3 END AS u FROM supplier UNION ALL SELECT n_nationkey, CASE WHEN n_regionkey % 2 = 0 THEN 1.0 / 3 ELSE 2.0 / 3 END FROM nation),
e AS (SELECT s AS x, n AS y, w FROM pr UNION ALL SELECT n, s, w FROM pr),
f0 AS (SELECT x, y, 0.5::DOUBLE AS p FROM e), v0 AS (SELECT x, y, 0.5::DOUBLE AS p FROM e)
"""


def _loopy_sql() -> str:
    """f: factor to x (first key), v: x to the factor; p of state 1; unary messages arrive from round 1 on."""
    out = _LOOPY
    for i in (1, 2, 3):
        unary = "0.5::DOUBLE" if i == 1 else "u"
        out += f""", f{i} AS (SELECT e.x, e.y, ((1 - v.p) + e.w * v.p) / (1 + e.w) AS p FROM e JOIN v{i - 1} v ON v.x = e.y AND v.y = e.x),
t{i} AS (SELECT x, sum(ln(p)) AS l1, sum(ln(1 - p)) AS l0 FROM f{i - 1} GROUP BY x),
v{i} AS (SELECT f.x, f.y, 1 / (1 + exp((l0 - ln(1 - f.p) + ln(1 - {unary})) - (l1 - ln(f.p) + ln({unary})))) AS p FROM f{i - 1} f JOIN t{i} USING (x) JOIN un ON un.v = f.x)
"""
    return out + """SELECT v::BIGINT AS var_id, round(1 / (1 + exp((coalesce(l0, 0) + ln(1 - u)) - (coalesce(l1, 0) + ln(u)))), 6) AS p
FROM un LEFT JOIN (SELECT x, sum(ln(p)) AS l1, sum(ln(1 - p)) AS l0 FROM f3 GROUP BY x) t ON t.x = un.v"""


_PARITY = """WITH d AS (SELECT item_id, k AS digit, ('0x' || substr(md5(text), k::BIGINT + 1, 1))::INTEGER AS v FROM benchmark, generate_series(0, 31) t(k)),
b AS (SELECT item_id, digit, i, CASE WHEN i < 4 THEN (v >> i) & 1 ELSE bit_count(v) % 2 END AS bit FROM d, (VALUES (0), (1), (2), (3), (4)) t(i)),
s AS (SELECT *, CASE WHEN (digit * 5 + i + item_id) % 7 = 3 THEN 1 - bit ELSE bit END AS seen FROM b), t AS (SELECT *, CASE seen WHEN 1 THEN -0.8 ELSE 0.8 END::DOUBLE AS t FROM s),
q AS (SELECT *, (1 - product(t) OVER (PARTITION BY item_id, digit) / t) / 2 AS odd, (1 - t) / 2 AS p FROM t), r AS (SELECT *, p * odd / (p * odd + (1 - p) * (1 - odd)) AS p1 FROM q)
"""
ORACLES = {
    "events_filter": _EVENTS + "SELECT event_id, round(f1, 6) AS p1 FROM post",
    "events_smooth": _EVENTS + "SELECT event_id, round(s1, 6) AS p1 FROM post",
    "events_contract": _EVENTS + "SELECT event_id, round(s1, 6) AS p1 FROM post",
    "events_loglik": _EVENTS + "SELECT user_id, round(arg_max(ll, n), 4) AS loglik, count(*)::BIGINT AS n_events FROM post GROUP BY user_id",
    "conversation_smooth": _TURNS + "SELECT conv_id, turn, round(s1, 6) AS p1 FROM post",
    "doc_quality_posterior": _DOCS + "SELECT doc_id, round(p, 6) AS p FROM p WHERE class = 1",
    "embedding_class_posterior": _VECS + "SELECT vec_id, class, round(p, 6) AS p FROM p",
    "embedding_confusion": _VECS + "SELECT label, predicted, count(*)::BIGINT AS n FROM (SELECT vec_id, arg_max(class, (round(p, 9), -class)) AS predicted FROM p GROUP BY vec_id) JOIN embeddings USING (vec_id) GROUP BY ALL",
    "page_site_posterior": _PAGES + "SELECT * FROM post",
    "brand_tree_marginals": _BRANDS + "SELECT * FROM post",
    "uncertain_topk": _BRANDS + "SELECT p_brand, round(sum(CASE WHEN p > 0 THEN -p * ln(p) ELSE 0 END), 4) AS entropy FROM post GROUP BY p_brand ORDER BY entropy DESC, p_brand LIMIT 10",
    "map_state": _BRANDS + "SELECT p_brand, arg_max(state, (p, -state)) AS state FROM post GROUP BY p_brand",
    "parity_decode": _PARITY + "SELECT item_id, sum((seen <> bit)::INT)::BIGINT AS errors_before, sum(((p1 > 0.5)::INT <> bit)::INT)::BIGINT AS errors_after, round(sum(p1), 4) AS sum_p1 FROM r GROUP BY item_id",
    "parity_marginals": _PARITY + "SELECT item_id::BIGINT AS item_id, digit::BIGINT AS digit, i::BIGINT AS i, round(p1, 6) AS p1 FROM r",
    "tree_supplier_nation": _LOOPY + """, te AS (SELECT x AS s, y AS n, w FROM (SELECT *, min(y) OVER (PARTITION BY x) AS least FROM e WHERE x >= 1000) WHERE x = 1000 OR y = least),
m AS (SELECT s, n, w, ln(u * w + 1 - u) AS m1, ln(u + (1 - u) * w) AS m0 FROM te JOIN un ON v = s WHERE s <> 1000),
a AS (SELECT v AS n, ln(u) + coalesce(sum(m1), 0) AS a1, ln(1 - u) + coalesce(sum(m0), 0) AS a0 FROM un LEFT JOIN m ON n = v WHERE v < 1000 GROUP BY v, u),
r AS (SELECT n, w, a1, a0, greatest(a1, a0) + ln(w * exp(a1 - greatest(a1, a0)) + exp(a0 - greatest(a1, a0))) AS r1, greatest(a1, a0) + ln(exp(a1 - greatest(a1, a0)) + w * exp(a0 - greatest(a1, a0))) AS r0 FROM te JOIN a USING (n) WHERE s = 1000),
c AS (SELECT ln(u) + coalesce((SELECT sum(r1) FROM r), 0) AS c1, ln(1 - u) + coalesce((SELECT sum(r0) FROM r), 0) AS c0 FROM un WHERE v = 1000),
d AS (SELECT n, w, c1 - r1 - greatest(c1 - r1, c0 - r0) AS x1, c0 - r0 - greatest(c1 - r1, c0 - r0) AS x0 FROM r, c),
b AS (SELECT a.n, a1 + coalesce(ln(w * exp(x1) + exp(x0)), 0) AS b1, a0 + coalesce(ln(exp(x1) + w * exp(x0)), 0) AS b0 FROM a LEFT JOIN d USING (n)),
l AS (SELECT s, u, w, b1 - m1 - greatest(b1 - m1, b0 - m0) AS q1, b0 - m0 - greatest(b1 - m1, b0 - m0) AS q0 FROM m JOIN b USING (n) JOIN un ON v = s)
SELECT v::BIGINT AS var_id, round(p, 6) AS p FROM (
  SELECT n AS v, 1 / (1 + exp(b0 - b1)) AS p FROM b UNION ALL SELECT 1000, 1 / (1 + exp(c0 - c1)) FROM c
  UNION ALL SELECT s, u * (exp(q1) * w + exp(q0)) / (u * (exp(q1) * w + exp(q0)) + (1 - u) * (exp(q1) + exp(q0) * w)) FROM l
  UNION ALL SELECT v, u FROM un WHERE v > 1000 AND v NOT IN (SELECT s FROM te))""",
    "loopy_supplier_nation_3it": _loopy_sql(),
    "leaf_nodes": _LOOPY + "SELECT 'F' AS kind, v::BIGINT AS id FROM un UNION ALL SELECT 'V', v::BIGINT FROM un WHERE v NOT IN (SELECT x FROM e)",
    "evidence_slice_counts": _LOOPY + "SELECT (1000000 + (x - 1000) * 1000 + y)::BIGINT AS factor_id, 2::BIGINT AS n_cells, (w + 1)::BIGINT AS total FROM e WHERE x >= 1000",
    "bucket_range_join": "SELECT CASE WHEN o_totalprice < 50000 THEN 0 WHEN o_totalprice < 150000 THEN 1 WHEN o_totalprice < 300000 THEN 2 ELSE 3 END::INTEGER AS bucket, count(*)::BIGINT AS n_orders FROM orders GROUP BY bucket",
    "asof_state": "SELECT user_id, strftime(ts, '%Y-%m-%d') AS day, arg_max(event_id, (ts, event_id)) AS event_id FROM events WHERE ts <= date_trunc('day', ts) + INTERVAL 12 HOUR GROUP BY ALL",
    "frontier_semi": "SELECT o_orderstatus, count(*)::BIGINT AS n_orders FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_custkey % 4 = 0) GROUP BY o_orderstatus",
    "domain_anti": "SELECT count(*)::BIGINT AS n_leaf_orders FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
    "scope_intersect": "SELECT s_nationkey AS nation FROM supplier INTERSECT SELECT c_nationkey FROM customer",
}
