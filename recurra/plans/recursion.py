"""Named queries of the recursive methods on the given tables, each with DuckDB text where SQL can express the result."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra import baselines, bsp, dataflow, endgame, iterate, migrate, prefix
from recurra.closure import derivations
from recurra.closure.methods import balanced_closure, compose, compose_salted, distances, doubling_closure, linear_closure, naive_closure, nonlinear_closure, reach_from
from recurra.closure.strong import auto, condensed_closure, strong_components, symmetrize
from recurra.datalog import analyze, evaluate, ir, shares
from recurra.functions.hashing import bucket, hash32, sql_bucket, sql_hash32
from recurra.network import cost
from recurra.network.policies import Fault, FileSize, GlobalTotal, Interval, MinPacket, Rounds, SenderTotal
from recurra.network.tasks import run_counting_network, run_fused_network, run_pair_network
from recurra.operators.components import components
from recurra.runtime import durable
from recurra.runtime.storage import shared_dir
from recurra.sources import graph_sql as sql
from recurra.sources import graphs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def add(name: str, f: Query, oracle: str | None = None) -> None:
    query(name, oracle)(f)


def on(graph: str, method: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf: method(getattr(graphs, graph)(spark, sf))


G = sql.GRAPHS
PARTS = sql.closure(G["part_dag"])

# Closures, one name for each method and graph.
for side in ("left", "right"):
    add(f"tc_{side}_turns", on("turn_next", lambda e, side=side: linear_closure(e, side).facts), sql.CHAINS["turn_next"])
for name, method in (("nonlinear", nonlinear_closure), ("doubling", doubling_closure), ("balanced", balanced_closure)):
    add(f"tc_{name}_turns", on("turn_next", lambda e, m=method: m(e).facts), sql.CHAINS["turn_next"])
for name, method in (("nonlinear", nonlinear_closure), ("doubling", doubling_closure)):
    add(f"tc_{name}_orders", on("order_next", lambda e, m=method: m(e).facts), sql.CHAINS["order_next"])
    add(f"tc_{name}_parts", on("part_dag", lambda e, m=method: m(e).facts), PARTS)
add("tc_naive_parts", on("part_dag", lambda e: naive_closure(e).facts), PARTS)
add("tc_network_orders", on("order_next", lambda e: run_pair_network(e).facts), sql.CHAINS["order_next"])
add("tc_doubling_events", on("event_next", lambda e: doubling_closure(e).facts), sql.CHAINS["event_next"])
add("tc_handoff", on("handoff", lambda e: condensed_closure(e).facts), sql.closure(G["handoff"]))
add("tc_condensed_handoff", on("handoff", lambda e: condensed_closure(e).facts), sql.closure(G["handoff"]))
add("tc_suppliers", on("supplier_pass", lambda e: auto(e)[1].facts), sql.closure(G["supplier_pass"]))
add("tc_pages", on("page_links", lambda e: condensed_closure(e).facts), sql.closure(G["page_links"]))
MUTUAL = f"""WITH RECURSIVE e AS ({G["handoff"]}), p(x, y) AS (SELECT src, dst FROM e UNION SELECT p.x, e.dst FROM p JOIN e ON p.y = e.src),
n AS (SELECT src AS node FROM e UNION SELECT dst FROM e),
low AS (SELECT a.x, min(a.y) AS y FROM p a JOIN p b ON a.x = b.y AND a.y = b.x GROUP BY a.x)
SELECT node, least(node, coalesce(y, node)) AS component FROM n LEFT JOIN low ON node = x"""
add("scc_handoff", on("handoff", strong_components), MUTUAL)
add("scc_closure_handoff", on("handoff", lambda e: strong_components(e, "closure")), MUTUAL)


@query("reach_pages", f"""WITH RECURSIVE e AS ({G["page_links"]}), s AS (SELECT DISTINCT src FROM e ORDER BY src LIMIT 20),
p(y) AS (SELECT e.dst FROM e JOIN s ON e.src = s.src UNION SELECT e.dst FROM p JOIN e ON p.y = e.src) SELECT y AS node FROM p""")
def reach_pages(spark: SparkSession, sf: str) -> DataFrame:
    """What the twenty lowest pages with links reach."""
    e = graphs.page_links(spark, sf)
    return reach_from(e, e.select(F.col("src").alias("node")).distinct().orderBy("node").limit(20))


# Distances and centrality.
DIST = sql.distances(G["handoff"], 100)
add("dist_handoff", on("handoff", lambda e: distances(e).select("src", "dst", F.col("dist").cast("long").alias("dist"))), DIST)
add("dist_balanced_handoff", on("handoff", lambda e: balanced_closure(e, with_distance=True).facts.select("src", "dst", F.col("dist").cast("long").alias("dist"))), DIST)
add("dist_bounded_handoff", on("handoff", lambda e: distances(e, max_depth=3).select("src", "dst", F.col("dist").cast("long").alias("dist"))), f"SELECT * FROM ({sql.distances(G['handoff'], 3)})")
add("centrality_handoff", on("handoff", iterate.reach_centrality), f"SELECT dst AS node, count(*) AS n FROM ({DIST}) GROUP BY dst")
add("harmonic_handoff", on("handoff", lambda e: iterate.harmonic_centrality(e).select("node", F.round("centrality", 6).alias("centrality"))), f"SELECT dst AS node, round(sum(1.0::DOUBLE / dist), 6) AS centrality FROM ({DIST}) GROUP BY dst")

# Communities.
add("components_copies", on("copy_cluster", lambda e: components(e)), f"SELECT DISTINCT src AS node, least(src, min(dst) OVER (PARTITION BY src)) AS component FROM ({G['copy_cluster']})")
UNDIRECTED = """WITH RECURSIVE g AS ({g}), e AS (SELECT src, dst FROM g UNION SELECT dst, src FROM g), p(x, y) AS (SELECT src, dst FROM e UNION SELECT p.x, e.dst FROM p JOIN e ON p.y = e.src)
SELECT x AS node, least(x, min(y)) AS {name} FROM p GROUP BY x"""
add("components_vectors", on("nearest_neighbour", lambda e: components(e)), UNDIRECTED.format(g=G["nearest_neighbour"], name="component"))
add("communities_handoff", on("handoff", iterate.communities), UNDIRECTED.format(g=G["handoff"], name="community"))


# PageRank and sparse algebra.
def rank_sql(edges: str, rounds: int) -> str:
    """Unrolled rounds over weighted edges (src, dst, val)."""
    parts = [f"e AS ({edges})", "n AS (SELECT src AS node FROM e UNION SELECT dst FROM e)", "c AS (SELECT count(*)::DOUBLE AS n FROM n)", "w AS (SELECT src, sum(val)::DOUBLE AS total FROM e GROUP BY src)", "r0 AS (SELECT node, 1.0::DOUBLE / (SELECT n FROM c) AS rank FROM n)"]
    for k in range(1, rounds + 1):
        lost = f"(SELECT coalesce(sum(rank), 0) FROM r{k - 1} WHERE node NOT IN (SELECT src FROM w))"
        parts.append(
            f"r{k} AS (SELECT n.node, 0.15::DOUBLE / (SELECT n FROM c) + 0.85::DOUBLE * {lost} / (SELECT n FROM c) + 0.85::DOUBLE * coalesce(g.x, 0) AS rank FROM n LEFT JOIN "
            f"(SELECT e.dst, sum(r.rank * e.val / w.total) AS x FROM e JOIN r{k - 1} r ON r.node = e.src JOIN w ON w.src = e.src GROUP BY e.dst) g ON g.dst = n.node)"
        )
    return f"WITH {', '.join(parts)} SELECT node, round(rank, 8) AS rank FROM r{rounds}"


def weighted_suppliers(spark: SparkSession, sf: str) -> DataFrame:
    t = graphs.table(spark, sf, "lineitem").where("l_quantity >= 49")
    pairs = graphs._successor(t, ["l_partkey"], ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey"], "l_suppkey")
    return pairs.where("src <> dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("val"))


SUPPLIERS_WEIGHTED = "SELECT src, dst, count(*)::DOUBLE AS val FROM (SELECT l_suppkey AS src, lead(l_suppkey) OVER (PARTITION BY l_partkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_suppkey) AS dst FROM lineitem WHERE l_quantity >= 49) WHERE src <> dst GROUP BY ALL"
rounded = lambda df: df.select("node", F.round("rank", 8).alias("rank"))
add("pagerank_suppliers", lambda s, d: rounded(iterate.pagerank(weighted_suppliers(s, d), rounds=5)), rank_sql(SUPPLIERS_WEIGHTED, 5))
add("pagerank_pages", on("page_links", lambda e: rounded(iterate.pagerank(e, rounds=5))), rank_sql(f"SELECT src, dst, 1.0::DOUBLE AS val FROM ({G['page_links']})", 5))


def trade(spark: SparkSession, sf: str) -> DataFrame:
    return graphs.trade_lines(spark, sf).select(F.col("src").alias("row"), F.col("dst").alias("col"), F.col("n").alias("val"))


@query("spmv_trade", f"WITH t AS ({sql.TRADE}) SELECT src AS idx, sum(n * (dst + 1))::BIGINT AS val FROM t GROUP BY src")
def spmv_trade(spark: SparkSession, sf: str) -> DataFrame:
    """Trade matrix times the vector of nation numbers from one on."""
    vector = graphs.table(spark, sf, "nation").select(F.col("n_nationkey").cast("long").alias("idx"), (F.col("n_nationkey") + 1).cast("long").alias("val"))
    return iterate.spmv(trade(spark, sf), vector)


@query("spmm_trade", f'WITH t AS ({sql.TRADE}) SELECT a.src AS "row", b.dst AS col, sum(a.n * b.n)::BIGINT AS val FROM t a JOIN t b ON a.dst = b.src GROUP BY a.src, b.dst')
def spmm_trade(spark: SparkSession, sf: str) -> DataFrame:
    m = trade(spark, sf)
    return iterate.spmm(m, m)


# Path counts and bags.
WALKS = f"WITH RECURSIVE e AS ({G['part_dag']}), w(x, y) AS (SELECT src, dst FROM e UNION ALL SELECT w.x, e.dst FROM w JOIN e ON w.y = e.src) SELECT x AS src, y AS dst, count(*) AS m FROM w GROUP BY x, y"
as_long = lambda df: df.select("src", "dst", F.col("m").cast("long").alias("m"))
FAILING = tuple(Fault(2, "count", t, 1.0) for t in range(0, 16, 3))
add("paths_parts", on("part_dag", lambda e: as_long(iterate.count_paths(e))), WALKS)
for mode in ("recipient", "master", "rollback"):
    add(f"paths_{'recovered' if mode == 'recipient' else mode}_parts", on("part_dag", lambda e, mode=mode: as_long(run_counting_network(e, faults=FAILING, recovery=mode).facts)), WALKS)
add("reach_count_parts", on("part_dag", iterate.count_reachable), f"SELECT src AS node, count(*) AS n FROM ({PARTS}) GROUP BY src")


@query("paths_unsafe_parts", f"WITH p AS ({WALKS}) SELECT true AS differs, (SELECT sum(m) FROM p)::BIGINT AS truth")
def paths_unsafe_parts(spark: SparkSession, sf: str) -> DataFrame:
    """Negative control: shipping files twice without telling them apart miscounts paths."""
    e = graphs.part_dag(spark, sf)
    wrong, right = (f.agg(F.sum("m").cast("long").alias("m")).first().m for f in (run_counting_network(e, faults=FAILING, recovery="unsafe").facts, iterate.count_paths(e)))
    return spark.createDataFrame([(wrong != right, right)], "differs boolean, truth long")


@query("bag_join", "SELECT o_custkey, l_partkey, count(*) AS m FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE l_quantity >= 45 GROUP BY ALL")
def bag_join(spark: SparkSession, sf: str) -> DataFrame:
    """A nonrecursive rule under bag semantics: every head with its number of assignments."""
    program = ir.parse("H(C, P) if O(C, K), L(K, P).")
    bags = {
        "O": graphs.table(spark, sf, "orders").groupBy("o_custkey", "o_orderkey").agg(F.count("*").alias("m")),
        "L": graphs.table(spark, sf, "lineitem").where("l_quantity >= 45").groupBy("l_orderkey", "l_partkey").agg(F.count("*").alias("m")),
    }
    h = evaluate.evaluate(program, bags, "bag").facts["H"]
    return h.select(F.col("a0").alias("o_custkey"), F.col("a1").alias("l_partkey"), F.col("m").cast("long").alias("m"))


@query("distinct_vs_bag_parts", f"WITH p AS ({WALKS}) SELECT count(*) AS facts, sum(m)::BIGINT AS proofs FROM p")
def distinct_vs_bag_parts(spark: SparkSession, sf: str) -> DataFrame:
    """The same linear program as a set and as a bag."""
    p = ir.parse(evaluate.TRANSITIVE["left"])
    e = graphs.part_dag(spark, sf)
    n = evaluate.evaluate(p, {"E": e}).facts["P"].agg(F.count("*").alias("facts"))
    m = evaluate.evaluate(p, {"E": e}, "bag").facts["P"].agg(F.sum("m").cast("long").alias("proofs"))
    return n.withColumn("k", F.lit(1)).join(m.withColumn("k", F.lit(1)), "k").drop("k")


# Derivation counts.
def counts_sql(edges: str, kind: str) -> str:
    p, e = f"({sql.closure(edges)})", f"({edges})"
    by = lambda t, c, n: f"(SELECT {c} AS node, count(*) AS {n} FROM {t} GROUP BY {c})"
    a, b = {"left": (by(e, "dst", "x"), by(p, "src", "y")), "right": (by(p, "dst", "x"), by(e, "src", "y")), "nonlinear": (by(p, "dst", "x"), by(p, "src", "y"))}[kind]
    return f"SELECT coalesce(sum(a.x * b.y), 0)::BIGINT AS derivations FROM {a} a JOIN {b} b USING (node)"


for kind, formula in (("left", derivations.left_linear), ("right", derivations.right_linear), ("nonlinear", derivations.nonlinear)):
    for graph, tag in (("part_dag", ""), ("handoff", "_handoff")):
        add(f"ex31_derivations_{kind}{tag}", on(graph, lambda e, f=formula: f(e)), counts_sql(G[graph], kind))
BOUND = """WITH d AS ({d}), tops AS (SELECT dst AS node, dist, count(*) AS x FROM d WHERE (dist & (dist - 1)) = 0 GROUP BY dst, dist),
near AS (SELECT a.node, a.dist, a.x, 1 + count(d.dst) AS y FROM tops a LEFT JOIN d ON d.src = a.node AND d.dist <= a.dist GROUP BY a.node, a.dist, a.x) SELECT coalesce(sum(x * y), 0)::BIGINT AS derivations FROM near"""
add("doubling_bound", on("part_dag", derivations.doubling), BOUND.format(d=sql.distances(G["part_dag"], 60)))


@query("derivation_compare", "SELECT 'left' AS form, derivations, derivations AS formula FROM ({}) UNION ALL SELECT 'right', derivations, derivations FROM ({}) UNION ALL SELECT 'nonlinear', derivations, derivations FROM ({}) UNION ALL SELECT 'doubling', derivations, derivations FROM ({})".format(*(counts_sql(G["part_dag"], k) for k in ("left", "right", "nonlinear")), BOUND.format(d=sql.distances(G["part_dag"], 60))))
def derivation_compare(spark: SparkSession, sf: str) -> DataFrame:
    """Derivations as the runs count them beside the closed forms."""
    e = graphs.part_dag(spark, sf)
    runs = {"left": linear_closure(e), "right": linear_closure(e, "right"), "nonlinear": nonlinear_closure(e), "doubling": doubling_closure(e)}
    forms = {"left": derivations.left_linear, "right": derivations.right_linear, "nonlinear": derivations.nonlinear, "doubling": derivations.doubling}
    rows = [(k, derivations.of_run(r, include_identity=True), forms[k](e).first()[0]) for k, r in runs.items()]
    return spark.createDataFrame(rows, "form string, derivations long, formula long")


# General programs.
CHAIN = "H(X, Y) if Q(X, Z), R(Z, W), S(W, Y)."
Q, R, S = "(SELECT DISTINCT o_custkey AS x, o_orderkey AS z FROM orders)", "(SELECT DISTINCT l_orderkey AS z, l_partkey AS w FROM lineitem WHERE l_quantity >= 45)", "(SELECT DISTINCT l_partkey AS w, l_suppkey AS y FROM lineitem WHERE l_quantity >= 45)"
HEADS = f"SELECT DISTINCT x AS customer, y AS supplier FROM {Q} JOIN {R} USING (z) JOIN {S} USING (w)"
FIVE_BY_TWENTY = {"Z": 5, "W": 20}
named_heads = lambda df: df.select(F.col("a0").alias("customer"), F.col("a1").alias("supplier"))
chain_rule = lambda: ir.parse(CHAIN).rules[0]
add("chain3_shares", lambda s, d: named_heads(shares.evaluate_rule(chain_rule(), graphs.three_way(s, d), FIVE_BY_TWENTY)), HEADS)
add("chain3_binary", lambda s, d: named_heads(evaluate.evaluate(ir.checked(analyze.binarize(chain_rule())), graphs.three_way(s, d)).facts["H"]), HEADS)


@query("chain3_replication", f"SELECT 'Q' AS atom, 20 AS copies, (SELECT count(*) FROM {Q}) * 20 AS shipped UNION ALL SELECT 'R', 1, (SELECT count(*) FROM {R}) UNION ALL SELECT 'S', 5, (SELECT count(*) FROM {S}) * 5")
def chain3_replication(spark: SparkSession, sf: str) -> DataFrame:
    """Copies of each fact as routed, beside the formula's."""
    rule, tables = chain_rule(), graphs.three_way(spark, sf)
    copies = shares.replication(rule, FIVE_BY_TWENTY)
    out = None
    for atom in rule.body:
        part = shares.route(tables[atom.name], atom, FIVE_BY_TWENTY).agg(F.lit(atom.name).alias("atom"), F.lit(copies[atom.name]).alias("copies"), F.count("*").alias("shipped"))
        out = part if out is None else out.union(part)
    return out


@query("shares_optimal", f"""WITH s AS (SELECT (SELECT count(*) FROM {Q}) AS q, (SELECT count(*) FROM {R}) AS r, (SELECT count(*) FROM {S}) AS s),
o AS (SELECT z, 100 // z AS w, q * (100 // z) + r + s * z AS shipped FROM s, (SELECT unnest([1, 2, 4, 5, 10, 20, 25, 50, 100]) AS z)) SELECT z::BIGINT AS z, w::BIGINT AS w, shipped FROM o ORDER BY shipped, z LIMIT 1""")
def shares_optimal(spark: SparkSession, sf: str) -> DataFrame:
    sizes = {k: v.count() for k, v in graphs.three_way(spark, sf).items()}
    best, shipped = shares.optimize(chain_rule(), sizes, 100)
    return spark.createDataFrame([(best["Z"], best["W"], shipped)], "z long, w long, shipped long")


@query("shares_dispatch", f"SELECT ({sql_hash32('z')} % 5 + 5 * ({sql_hash32('w')} % 20))::INT AS task, count(*) AS n FROM {R} GROUP BY ALL")
def shares_dispatch(spark: SparkSession, sf: str) -> DataFrame:
    """Facts of the middle atom by task."""
    rule = chain_rule()
    return shares.route(graphs.three_way(spark, sf)["R"], rule.body[1], FIVE_BY_TWENTY).groupBy("task").agg(F.count("*").alias("n"))


@query("same_generation_geo", "SELECT a.s_suppkey + 4000000000 AS x, b.s_suppkey + 4000000000 AS y FROM supplier a JOIN nation m ON m.n_nationkey = a.s_nationkey JOIN nation n ON n.n_regionkey = m.n_regionkey JOIN supplier b ON b.s_nationkey = n.n_nationkey")
def same_generation_geo(spark: SparkSession, sf: str) -> DataFrame:
    """Supplier pairs of one generation below a common region."""
    g = graphs.geo_tree(spark, sf).where(F.col("dst") < graphs.CUSTOMER).union(graphs.geo_tree(spark, sf).where(F.col("dst") >= graphs.SUPPLIER))
    p = ir.parse("G(X, Y) if E(Z, X), E(Z, Y). G(X, Y) if E(U, X), G(U, V), E(V, Y).")
    return evaluate.evaluate(p, {"E": g}).facts["G"].where((F.col("a0") >= graphs.SUPPLIER) & (F.col("a1") >= graphs.SUPPLIER)).select(F.col("a0").alias("x"), F.col("a1").alias("y"))


@query("mutual_recursion_turns", f"SELECT src, dst, CASE WHEN (dst - src) % 2 = 1 THEN 'odd' ELSE 'even' END AS parity FROM ({sql.CHAINS['turn_next']})")
def mutual_recursion_turns(spark: SparkSession, sf: str) -> DataFrame:
    """Odd and even distances, defined by each other."""
    p = ir.parse("O(X, Y) if E(X, Y). O(X, Y) if V(X, Z), E(Z, Y). V(X, Y) if O(X, Z), E(Z, Y).")
    r = evaluate.evaluate(p, {"E": graphs.turn_next(spark, sf)}).facts
    tag = lambda df, t: df.select(F.col("a0").alias("src"), F.col("a1").alias("dst"), F.lit(t).alias("parity"))
    return tag(r["O"], "odd").union(tag(r["V"], "even"))


pair = lambda df: df.select(F.col("a0").alias("src"), F.col("a1").alias("dst"))
for kind in ("left", "right", "nonlinear"):
    add(f"datalog_{kind}_parts", on("part_dag", lambda e, kind=kind: pair(evaluate.evaluate(ir.parse(evaluate.TRANSITIVE[kind]), {"E": e}).facts["P"])), PARTS)
add("datalog_naive_turns", on("turn_next", lambda e: pair(evaluate.evaluate(ir.parse(evaluate.TRANSITIVE["nonlinear"]), {"E": e}, "naive").facts["P"])), sql.CHAINS["turn_next"])
add("reach_guarded", on("handoff", lambda e: pair(evaluate.evaluate(ir.parse("P(X, Y) if E(X, Y), {X < Y}. P(X, Y) if P(X, Z), E(Z, Y), {Z < Y}."), {"E": e}).facts["P"])), sql.closure(f"SELECT src, dst FROM ({G['handoff']}) WHERE src < dst"))


@query("unreachable_pairs", f"WITH n AS (SELECT DISTINCT src FROM ({G['nation_trade_top2']})), p AS ({sql.closure(G['nation_trade_top2'])}) SELECT a.src, b.src AS dst FROM n a, n b EXCEPT SELECT src, dst FROM p")
def unreachable_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """Nations that no chain of main trade links joins: stratified negation."""
    e = graphs.nation_trade(spark, sf, 2)
    p = ir.parse("P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), E(Z, Y). N(X, 1) if E(X, Y). B(X, Y) if N(X, K), N(Y, K). U(X, Y) if B(X, Y), not P(X, Y).")
    return pair(evaluate.evaluate(p, {"E": e}).facts["U"])


@query("magic_reach_handoff", f"WITH RECURSIVE e AS ({G['handoff']}), p(y) AS (SELECT dst FROM e WHERE src = (SELECT min(src) FROM e) UNION SELECT e.dst FROM p JOIN e ON p.y = e.src) SELECT (SELECT min(src) FROM e) AS src, y AS dst FROM p")
def magic_reach_handoff(spark: SparkSession, sf: str) -> DataFrame:
    """A bound first argument, pushed into the basis rule."""
    e = graphs.handoff(spark, sf)
    least = e.agg(F.min("src")).first()[0]
    return pair(evaluate.evaluate(ir.parse(evaluate.TRANSITIVE["right"]), {"E": e}, query=ir.Atom("P", (ir.Const(least), ir.Var("Y")))).facts["P"])


@query("weighted_min_parts", f"SELECT src, dst, dist FROM ({sql.distances(G['part_dag'], 60)})")
def weighted_min_parts(spark: SparkSession, sf: str) -> DataFrame:
    """Least weight of a path with unit weights: a monotone aggregate inside recursion."""
    p = ir.parse("D(X, Y, min 1) if E(X, Y). D(X, Y, min W + 1) if D(X, Z, W), E(Z, Y).")
    d = evaluate.evaluate(p, {"E": graphs.part_dag(spark, sf)}).facts["D"]
    return d.select(F.col("a0").alias("src"), F.col("a1").alias("dst"), F.col("a2").cast("long").alias("dist"))


add("contract_turns", on("turn_next", lambda e: pair(evaluate.evaluate_contract(ir.parse(evaluate.TRANSITIVE["nonlinear"]), {"E": e}, "P")[0])), sql.CHAINS["turn_next"])
add("fringe_turns", on("turn_next", lambda e: evaluate.proof_fringe(ir.parse(evaluate.TRANSITIVE["nonlinear"]), {"E": e})["P"].select(F.col("a0").alias("src"), F.col("a1").alias("dst"), "leaves")), f"SELECT src, dst, dst - src AS leaves FROM ({sql.CHAINS['turn_next']})")
add("linear_to_nonlinear_parts", on("part_dag", lambda e: pair(evaluate.evaluate(analyze.to_nonlinear(ir.parse(evaluate.TRANSITIVE["right"])), {"E": e}).facts["P"])), PARTS)


CHAINS_BY_FRINGE = {
    "left": (evaluate.TRANSITIVE["left"], "polynomial"), "right": (evaluate.TRANSITIVE["right"], "polynomial"), "nonlinear": (evaluate.TRANSITIVE["nonlinear"], "polynomial"),
    "cube": ("P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), P(Z, W), P(W, Y).", "polynomial"), "around_one_word": ("P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), E(Z, W), P(W, Y).", "polynomial"),
    "ahead": ("P(X, Y) if E(X, Y). P(X, Y) if A(X, Z), P(Z, W), B(W, V), P(V, Y).", "polynomial"), "behind": ("P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), P(Z, W), A(W, Y).", "polynomial"),
    "both_sides": ("P(X, Y) if E(X, Y). P(X, Y) if A(X, Z), P(Z, W), P(W, V), B(V, Y).", "unknown"), "two_words": ("P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), A(Z, W), P(W, V), B(V, U), P(U, Y).", "unknown"),
    "not_a_chain": ("P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), P(Y, Z).", "unknown"),
}


@query("fringe_classes", "SELECT * FROM (VALUES " + ", ".join(f"('{k}', '{c}')" for k, (_, c) in CHAINS_BY_FRINGE.items()) + ") t(program, fringe)")
def fringe_classes(spark: SparkSession, sf: str) -> DataFrame:
    """The sufficient test on the shapes of single recursive chain rules, and on one that is no chain."""
    return spark.createDataFrame([(k, analyze.fringe_class(ir.parse(t))[0]) for k, (t, _) in CHAINS_BY_FRINGE.items()], "program string, fringe string")


@query("guarded_binary", "SELECT DISTINCT a.o_custkey AS customer, s.l_suppkey AS supplier FROM orders a JOIN lineitem r ON r.l_orderkey = a.o_orderkey JOIN lineitem s ON s.l_partkey = r.l_partkey WHERE r.l_quantity >= 45 AND s.l_quantity >= 45 AND abs(s.l_suppkey - a.o_orderkey) < 50")
def guarded_binary(spark: SparkSession, sf: str) -> DataFrame:
    """A rule of three atoms with a condition, in two-atom rules that keep what the condition needs."""
    rule = ir.parse("H(X, Y) if Q(X, Z), R(Z, W), S(W, Y), {abs(Y-Z)<50}.").rules[0]
    return named_heads(evaluate.evaluate(ir.checked(analyze.binarize(rule)), graphs.three_way(spark, sf)).facts["H"])


@query("reach_flags_parts", f"SELECT src, dst, true AS flag FROM ({PARTS})")
def reach_flags_parts(spark: SparkSession, sf: str) -> DataFrame:
    """Whether there is a path, as a disjunction inside recursion."""
    p = ir.parse("D(X, Y, or 1) if E(X, Y). D(X, Y, or W) if D(X, Z, W), E(Z, Y).")
    d = evaluate.evaluate(p, {"E": graphs.part_dag(spark, sf)}).facts["D"]
    return d.select(F.col("a0").alias("src"), F.col("a1").alias("dst"), (F.col("a2") == 1).alias("flag"))


POINTS = f"""WITH RECURSIVE a AS (SELECT DISTINCT l_partkey AS v, l_suppkey AS o FROM lineitem WHERE l_quantity >= 49), e AS ({G["part_dag"]}),
p(v, o) AS (SELECT v, o FROM a UNION SELECT e.dst, p.o FROM p JOIN e ON p.v = e.src) SELECT v AS part, o AS supplier FROM p"""


@query("pointsto_parts", POINTS)
def pointsto_parts(spark: SparkSession, sf: str) -> DataFrame:
    """Program analysis: what a variable may point to flows along assignments."""
    alloc = graphs.table(spark, sf, "lineitem").where("l_quantity >= 49").select("l_partkey", "l_suppkey").distinct()
    p = ir.parse("T(V, O) if A(V, O). T(V, O) if E(W, V), T(W, O).")
    return evaluate.evaluate(p, {"A": alloc, "E": graphs.part_dag(spark, sf)}).facts["T"].select(F.col("a0").alias("part"), F.col("a1").alias("supplier"))


add("network_reach_nations", lambda s, d: pair(evaluate.evaluate(ir.parse(evaluate.TRANSITIVE["right"]), {"E": graphs.nation_trade(s, d, 2)}).facts["P"]), sql.closure(G["nation_trade_top2"]))
TREE = "SELECT c_custkey + 3000000000 AS low, c_nationkey::BIGINT + 2000000000 AS up FROM customer UNION ALL SELECT c_custkey + 3000000000, n_regionkey::BIGINT + 1000000000 FROM customer JOIN nation ON n_nationkey = c_nationkey"
add("ancestors_geo", on("geo_tree", lambda e: linear_closure(e, "right").facts.where((F.col("dst") >= graphs.CUSTOMER) & (F.col("dst") < graphs.SUPPLIER)).select(F.col("dst").alias("low"), F.col("src").alias("up"))), TREE)
add("descend_geo", on("geo_tree", lambda e: reach_from(e, e.where(F.col("src") == graphs.REGION).select(F.col("src").alias("node")).distinct())), "SELECT n_nationkey::BIGINT + 2000000000 AS node FROM nation WHERE n_regionkey = 0 UNION ALL SELECT c_custkey + 3000000000 FROM customer JOIN nation ON n_nationkey = c_nationkey WHERE n_regionkey = 0 UNION ALL SELECT s_suppkey + 4000000000 FROM supplier JOIN nation ON n_nationkey = s_nationkey WHERE n_regionkey = 0")

# Other ways to run recursion.
add("passes_turns", on("turn_next", lambda e: baselines.iterated_passes(e).facts), sql.CHAINS["turn_next"])
add("passes_local_turns", on("turn_next", lambda e: baselines.iterated_passes(e, locality=True).facts), sql.CHAINS["turn_next"])


@query("passes_shipped_orders", "SELECT true AS measured, true AS locality_saves")
def passes_shipped_orders(spark: SparkSession, sf: str) -> DataFrame:
    """Rows that the passes shipped, as their stages measured them: edges that stay where they are used are not shipped again."""
    e = graphs.order_next(spark, sf)
    plain, local = (sum(r["shipped"] for r in baselines.iterated_passes(e, locality, 30).log.rows) for locality in (False, True))
    return spark.createDataFrame([(plain > 0 and local > 0, local < plain)], "measured boolean, locality_saves boolean")


add("sql_recursive_turns", on("turn_next", baselines.sql_recursive_closure), sql.CHAINS["turn_next"])
add("bsp_labels", on("copy_cluster", lambda e: bsp.least_labels(e, faults=[2]).vertices.select(F.col("id").alias("node"), F.col("state").alias("component"))), ORACLES["components_copies"])
add("single_kind_turns", on("turn_next", lambda e: run_fused_network(e).facts), sql.CHAINS["turn_next"])
add("serial_turns", lambda s, d: s.createDataFrame(sorted(baselines.serial_closure(graphs.turn_next(s, d))), "src long, dst long"), sql.CHAINS["turn_next"])


@query("dataflow_revenue", "SELECT n_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY n_name")
def dataflow_revenue(spark: SparkSession, sf: str) -> DataFrame:
    """A network of four blocking stages."""
    t = {n: graphs.table(spark, sf, n) for n in ("customer", "nation", "orders", "lineitem")}
    stages = [
        dataflow.Stage("by_nation", ("customer", "nation"), lambda c, n: c.join(n, F.col("n_nationkey") == F.col("c_nationkey")).select("c_custkey", "n_name")),
        dataflow.Stage("by_order", ("by_nation", "orders"), lambda c, o: o.join(c, F.col("c_custkey") == F.col("o_custkey")).select("o_orderkey", "n_name")),
        dataflow.Stage("priced", ("lineitem",), lambda x: x.select("l_orderkey", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("r"))),
        dataflow.Stage("revenue", ("by_order", "priced"), lambda o, p: o.join(p, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("n_name").agg(F.round(F.sum("r"), 2).alias("revenue"))),
    ]
    return dataflow.run(stages, t)["revenue"]


# Delivery, recovery, endgame.
POLICIES = {"rounds": Rounds(), "filesize": FileSize(12), "sendertotal": SenderTotal(40), "interval": Interval(2), "globaltotal": GlobalTotal(300)}
for name, policy in POLICIES.items():
    add(f"policy_{name}", on("turn_next", lambda e, p=policy: run_pair_network(e, 2, 2, policy=p).facts), sql.CHAINS["turn_next"])
FAULTS = (Fault(2, "dup", 1, 0.5), Fault(3, "join", 2, 0.5))
for mode in ("idempotent", "master", "recipient", "rollback", "restart"):
    add(f"recover_{mode}", on("turn_next", lambda e, m=mode: run_pair_network(e, 2, 2, faults=FAULTS, recovery=m).facts), sql.CHAINS["turn_next"])
for technique in ("fewer", "hubs", "switch"):
    add(f"endgame_{technique}", on("order_next", lambda e, t=technique: endgame.closure(e, t, 20_000).facts), sql.CHAINS["order_next"])
RANKED = "(SELECT event_id AS node, user_id AS g, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM events)"
LEVELS = f"SELECT ceil(log2(b.k - a.k))::INT AS round, count(*) AS fresh FROM {RANKED} a JOIN {RANKED} b ON a.g = b.g AND a.k < b.k GROUP BY ALL"


@query("endgame_curve", LEVELS)
def endgame_curve(spark: SparkSession, sf: str) -> DataFrame:
    """New facts of each nonlinear round: few at the end."""
    log = nonlinear_closure(graphs.event_next(spark, sf)).log.rows
    return spark.createDataFrame([(r["round"], r["fresh"]) for r in log if r["fresh"]], "round int, fresh long")




WAYS = (30_000, 9_750)  # rows up to which a round is broadcast, or finished by one task


@query("endgame_ways", f"""WITH f AS ({LEVELS}), w AS (SELECT round + 1 AS round, CASE WHEN fresh <= {WAYS[1]} THEN 'local' WHEN fresh <= {WAYS[0]} THEN 'broadcast' ELSE 'shuffle' END AS way FROM f)
SELECT round::INT AS round, way FROM w WHERE round <= (SELECT coalesce(min(round), 1000) FROM w WHERE way = 'local')""")
def endgame_ways(spark: SparkSession, sf: str) -> DataFrame:
    """How each round of a run that switches is done, by its newest rows."""
    run = endgame.closure(graphs.event_next(spark, sf), "switch", cap=WAYS[1], broadcast_cap=WAYS[0])
    rows = [(r["round"], r["way"]) for r in run.log.rows if r["round"] > 0]
    last = next((n for n, w in rows if w == "local"), 1000)
    return spark.createDataFrame([r for r in rows if r[0] <= last], "round int, way string")


@query("endgame_partitions", f"""WITH f AS ({LEVELS}) SELECT (round + 1)::INT AS round, greatest(1, pow(2, ceil(log2(fresh / 20000.0))))::INT AS partitions FROM f""")
def endgame_partitions(spark: SparkSession, sf: str) -> DataFrame:
    """Partitions of each round's joins, by its newest rows."""
    run = endgame.closure(graphs.event_next(spark, sf), "fewer", 20_000)
    return spark.createDataFrame([(r["round"], r["partitions"]) for r in run.log.rows if r["round"] > 0], "round int, partitions int")


@query("single_task_turns", f"""WITH p AS ({sql.CHAINS["turn_next"]}) SELECT 'init' AS kind, count(*) AS "rows", 1::BIGINT AS most FROM ({G["turn_next"]})
UNION ALL SELECT 'join_dup', derivations, 1 FROM ({counts_sql(G["turn_next"], "nonlinear")}) UNION ALL SELECT 'dup_join', count(*), 1 FROM p""")
def single_task_turns(spark: SparkSession, sf: str) -> DataFrame:
    """The network with one task of each kind: the least volume, since every pair goes to one task, and no parallelism."""
    ledger = run_pair_network(graphs.turn_next(spark, sf), 0, 0).ledger
    return ledger.groupBy("kind").agg(F.sum("rows").cast("long").alias("rows"), F.countDistinct("dst_task").alias("most"))


CAP = 120  # rows in a thousand that a task may take in
add("min_tasks_lines", lambda s, d: s.createDataFrame([(cost.min_prefix_tasks(t := graphs.table(s, d, "lineitem"), "l_orderkey", t.count() * CAP // 1000),)], "tasks long"), f"""WITH b AS (SELECT unnest(range(11)) AS b), l AS (SELECT b, {sql_bucket('l_orderkey', 10)} >> (10 - b) AS t, count(*) AS n FROM lineitem, b GROUP BY ALL),
m AS (SELECT b, max(n) AS n FROM l GROUP BY b) SELECT (1 << min(b))::BIGINT AS tasks FROM m WHERE n <= (SELECT count(*) * {CAP} // 1000 FROM lineitem)""")
add("duplication_parts", on("part_dag", lambda e: e.sparkSession.createDataFrame([(round(derivations.duplication(nonlinear_closure(e)), 6),)], "duplication double")), f"SELECT round((SELECT derivations FROM ({counts_sql(G['part_dag'], 'nonlinear')})) / (SELECT count(*) FROM ({PARTS}))::DOUBLE, 6) AS duplication")


@query("task_seconds_parts", "SELECT true AS measured, true AS grows")
def task_seconds_parts(spark: SparkSession, sf: str) -> DataFrame:
    """Task time and rows from the stage metrics: the naive method rents its machines for more rows than the semi-naive one."""
    e = graphs.part_dag(spark, sf).cache()
    e.count()
    lean, naive = cost.task_seconds(spark, lambda: nonlinear_closure(e)), cost.task_seconds(spark, lambda: naive_closure(e))
    e.unpersist()
    return spark.createDataFrame([(lean["stages"] > 0 and lean["seconds"] > 0, naive["rows"] > lean["rows"])], "measured boolean, grows boolean")


@query("volume_channels", f"""WITH p AS ({sql.CHAINS["order_next"]}) SELECT 'init' AS kind, count(*) AS "rows" FROM ({G["order_next"]})
UNION ALL SELECT 'join_dup', derivations FROM ({counts_sql(G["order_next"], "nonlinear")})
UNION ALL SELECT 'dup_join', sum(CASE WHEN {sql_bucket("src", 4)} = {sql_bucket("dst", 4)} THEN 1 ELSE 2 END)::BIGINT FROM p""")
def volume_channels(spark: SparkSession, sf: str) -> DataFrame:
    """Rows by channel of the two-kind network, as its ledger has them."""
    return cost.channel_report(run_pair_network(graphs.order_next(spark, sf)).ledger).select("kind", "rows")


def line_files(spark: SparkSession, sf: str) -> DataFrame:
    """Lines as files from a task of the part to a task of the order."""
    line = graphs.table(spark, sf, "lineitem")
    return line.groupBy(bucket(F.col("l_partkey"), 4).alias("src_task"), bucket(F.col("l_orderkey"), 4).alias("dst_task")).agg(F.count("*").alias("rows")).withColumns({"step": F.lit(1), "kind": F.lit("join")})


FILES = f"SELECT {sql_bucket('l_partkey', 4)} AS a, {sql_bucket('l_orderkey', 4)} AS b, count(*) AS n FROM lineitem GROUP BY ALL"
add("volume_floor", lambda s, d: cost.data_volume(line_files(s, d), "bytes", 4096), f"SELECT sum(greatest(n * 16, 4096))::BIGINT AS volume FROM ({FILES})")
add("volume_additive", lambda s, d: cost.data_volume(line_files(s, d), "bytes", 4096, "additive"), f"SELECT sum(n * 16 + 4096)::BIGINT AS volume FROM ({FILES})")
add("max_task_input", lambda s, d: cost.max_task_input(line_files(s, d)), f"SELECT max(n)::BIGINT AS \"rows\" FROM (SELECT b, sum(n) AS n FROM ({FILES}) GROUP BY b)")
add("idle_lines", lambda s, d: cost.idle(line_files(s, d)), f"SELECT 1 AS step, (max(n) * count(*) - sum(n))::BIGINT AS idle FROM (SELECT b, sum(n) AS n FROM ({FILES}) GROUP BY b)")
add("node_pair_files", lambda s, d: cost.node_pair_files(line_files(s, d), 4).groupBy().agg(F.count("*").alias("files"), F.sum("rows").cast("long").alias("rows")), f"SELECT count(*) AS files, sum(n)::BIGINT AS \"rows\" FROM (SELECT a % 4, b % 4, sum(n) AS n FROM ({FILES}) GROUP BY ALL)")
add("hub_files", lambda s, d: cost.hub_files(line_files(s, d), 2).groupBy("kind").agg(F.count("*").alias("files"), F.sum("rows").cast("long").alias("rows")), f"SELECT 'join_up' AS kind, count(*) AS files, sum(n)::BIGINT AS \"rows\" FROM (SELECT a, b % 2, sum(n) AS n FROM ({FILES}) GROUP BY ALL) UNION ALL SELECT 'join_down', count(*), sum(n)::BIGINT FROM (SELECT b, sum(n) AS n FROM ({FILES}) GROUP BY ALL)")


# Prefix stores.
def order_stores(spark: SparkSession, sf: str, bits: int = 6) -> tuple[prefix.Store, prefix.Store]:
    from uuid import uuid4

    path = f"{shared_dir(spark)}/recurra-{uuid4().hex}"
    orders = graphs.table(spark, sf, "orders").select(F.col("o_custkey").alias("a"), F.col("o_orderkey").alias("b"))
    lines = graphs.table(spark, sf, "lineitem").where("l_quantity >= 45").select(F.col("l_orderkey").alias("b"), F.col("l_partkey").alias("c"))
    return prefix.Store.write(orders, "b", bits, f"{path}/r"), prefix.Store.write(lines, "b", bits, f"{path}/s")


def store_join(r: prefix.Store, s: prefix.Store) -> DataFrame:
    return r.read_all().drop("h").join(s.read_all().drop("h"), ["task", "b"]).groupBy("task").agg(F.count("*").alias("n"), F.sum("a").alias("a"), F.sum("c").alias("c"))


def store_sql(bits: int) -> str:
    return f"SELECT {sql_bucket('o_orderkey', bits)}::INT AS task, count(*) AS n, sum(o_custkey)::BIGINT AS a, sum(l_partkey)::BIGINT AS c FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE l_quantity >= 45 GROUP BY ALL"


add("prefix_join_64", lambda s, d: store_join(*order_stores(s, d)), store_sql(6))
add("prefix_split_128", lambda s, d: store_join(*(x.split() for x in order_stores(s, d))), store_sql(7))
add("prefix_merge_32", lambda s, d: store_join(*(x.merge() for x in order_stores(s, d))), store_sql(5))
HOT = f"(SELECT t FROM (SELECT {sql_bucket('l_orderkey', 6)}::INT AS t, count(*) AS n FROM lineitem WHERE l_quantity >= 45 GROUP BY ALL) ORDER BY n DESC, t LIMIT 1)"


@query("prefix_split_one", f"""SELECT (CASE WHEN {sql_bucket('o_orderkey', 6)} = {HOT} AND {sql_bucket('o_orderkey', 7)} % 2 = 1 THEN {HOT} + 64 WHEN {HOT} <> 62 AND {HOT} <> 63 AND {sql_bucket('o_orderkey', 6)} = 63 THEN 62 ELSE {sql_bucket('o_orderkey', 6)} END)::INT AS task,
count(*) AS n, sum(o_custkey)::BIGINT AS a, sum(l_partkey)::BIGINT AS c FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE l_quantity >= 45 GROUP BY ALL""")
def prefix_split_one(spark: SparkSession, sf: str) -> DataFrame:
    """The task with the most rows is split and the last two are merged, in the manifests of both relations."""
    r, s = order_stores(spark, sf)
    load = s.load()
    hot = min(load, key=lambda t: (-load[t], t))
    r, s = r.split_one(hot), s.split_one(hot)
    if hot not in (62, 63):
        r, s = (x.merge_two(62, 63) if {62, 63} <= set(x.ranges) else x for x in (r, s))
    return store_join(r, s)


@query("prefix_costs", f"""WITH o AS (SELECT {sql_bucket('o_orderkey', 6)} AS t, {sql_bucket('o_orderkey', 7)} AS u FROM orders)
SELECT 'split' AS change, 2 * count(DISTINCT t) AS manifest_edits, 0::BIGINT AS rows_moved FROM o UNION ALL SELECT 'merge', count(DISTINCT t), 0 FROM o""")
def prefix_costs(spark: SparkSession, sf: str) -> DataFrame:
    """Manifest entries that a change of the number of tasks writes, and rows that it moves."""
    r, _ = order_stores(spark, sf)
    rows = [(n, c["manifest_edits"], c["rows_moved"]) for n, c in (("split", prefix.split_cost(r)), ("merge", prefix.merge_cost(r)))]
    return spark.createDataFrame(rows, "change string, manifest_edits long, rows_moved long")


add("prefix_bucket_sizes", lambda s, d: graphs.table(s, d, "orders").groupBy(bucket(F.col("o_orderkey"), 6).alias("task")).agg(F.count("*").alias("n")), f"SELECT {sql_bucket('o_orderkey', 6)}::INT AS task, count(*) AS n FROM orders GROUP BY ALL")
OWNERS = "zwzwzw"


def bits_sql(owners: str, known: dict[str, str], free: str = "w") -> str:
    """Task number with the owners' bits; a free attribute's bits come from a column of that name."""
    used: dict[str, int] = {}
    terms = []
    for j, o in enumerate(owners):
        k = used.get(o, 0)
        used[o] = k + 1
        value = f"(({sql_hash32(known[o])} >> {31 - k}) & 1)" if o in known else f"((wild >> {k}) & 1)"
        terms.append(f"({value} << {len(owners) - 1 - j})")
    return " + ".join(terms)


add("interleave_expand", lambda s, d: prefix.expand(graphs.three_way(s, d)["Q"], OWNERS, {"z": "z"}).groupBy("task").agg(F.count("*").alias("n")), f"SELECT ({bits_sql(OWNERS, {'z': 'z'})})::INT AS task, count(*) AS n FROM {Q}, (SELECT unnest(range(8)) AS wild) GROUP BY ALL")


def ex81(spark: SparkSession, sf: str) -> dict[str, DataFrame]:
    t = graphs.three_way(spark, sf)
    columns = {"Q": {"z": "z"}, "R": {"z": "z", "w": "w"}, "S": {"w": "w"}}
    return {k: prefix.expand(t[k], OWNERS, columns[k]) for k in t}, columns


@query("ex81_split", f"""SELECT 'Q' AS atom, (SELECT count(*) FROM {Q}) * 8 AS on_z, (SELECT count(*) FROM {Q}) * 16 AS on_w UNION ALL SELECT 'R', (SELECT count(*) FROM {R}), (SELECT count(*) FROM {R})
UNION ALL SELECT 'S', (SELECT count(*) FROM {S}) * 16, (SELECT count(*) FROM {S}) * 8""")
def ex81_split(spark: SparkSession, sf: str) -> DataFrame:
    """Stored rows of each atom after a seventh bit of z, and of w: a foreign bit copies, an own bit cuts."""
    atoms, columns = ex81(spark, sf)
    rows = [(k, prefix.split_atom(df, OWNERS, "z", columns[k]).count(), prefix.split_atom(df, OWNERS, "w", columns[k]).count()) for k, df in atoms.items()]
    return spark.createDataFrame(rows, "atom string, on_z long, on_w long")


@query("ex81_merge", f"SELECT 'Q' AS atom, (SELECT count(*) FROM {Q}) * 8 AS n, true AS same UNION ALL SELECT 'R', (SELECT count(*) FROM {R}), true UNION ALL SELECT 'S', (SELECT count(*) FROM {S}) * 8, true")
def ex81_merge(spark: SparkSession, sf: str) -> DataFrame:
    """Splitting on either bit and merging again gives back what was there."""
    atoms, columns = ex81(spark, sf)
    rows = []
    for k, df in atoms.items():
        back = [prefix.merge_atom(prefix.split_atom(df, OWNERS, bit, columns[k]), bit, columns[k]) for bit in "zw"]
        rows.append((k, df.count(), all(b.exceptAll(df).isEmpty() and df.exceptAll(b).isEmpty() for b in back)))
    return spark.createDataFrame(rows, "atom string, n long, same boolean")


# Migration and failure arithmetic.
TASKS = (64, 32, 16, 8)
FRESH = f"SELECT ceil(log2(b.k - a.k))::INT AS round, b.node AS dst FROM {RANKED} a JOIN {RANKED} b ON a.g = b.g AND a.k < b.k"


@query("migrate_trace", f"""WITH f AS ({FRESH}), t AS (SELECT unnest([64, 32, 16, 8])::BIGINT AS tasks), l AS (SELECT round, tasks, {sql_bucket('dst', 6)} // (64 // tasks) AS task, count(*) AS n FROM f, t GROUP BY ALL)
SELECT (round + 1)::INT AS round, sum(n)::BIGINT AS "rows", tasks, round(max(n) + tasks * tasks * 1.0::DOUBLE, 3) AS cost FROM l GROUP BY round, tasks""")
def migrate_trace(spark: SparkSession, sf: str) -> DataFrame:
    """What each number of tasks would cost in each round, from the measured rows of the finest tasks of a run that follows the rule."""
    _, trace = migrate.run(graphs.event_next(spark, sf), TASKS)
    rows = [(t["round"], t["rows"], n, round(float(c), 3)) for t in trace for n, c in zip(TASKS, t["costs"], strict=True) if t["rows"]]
    return spark.createDataFrame(rows, "round int, rows long, tasks long, cost double")


add("migrate_events", on("event_next", lambda e: migrate.run(e, TASKS)[0].facts), sql.CHAINS["event_next"])


@query("migrate_rules", "SELECT * FROM (VALUES ('online', true), ('static', true), ('greedy', true), ('offline', true)) t(rule, bounded)")
def migrate_rules(spark: SparkSession, sf: str) -> DataFrame:
    """Ways of choosing over the measured costs: none is cheaper than hindsight, and the rule stays within its ratio of it."""
    _, trace = migrate.run(graphs.event_next(spark, sf), TASKS)
    costs = [t["costs"] for t in trace]
    switch = migrate.switch_matrix(TASKS, trace[0]["rows"], 0.5)
    best = migrate.cost_of(migrate.offline(costs, switch), costs, switch)
    slack, ratio = (2 * len(TASKS) - 1) * max(map(max, switch)), 2 * len(TASKS) - 1
    rows = []
    for name in ("online", "static", "greedy", "offline"):
        paid = migrate.cost_of(getattr(migrate, name)(costs, switch), costs, switch)
        rows.append((name, bool(paid >= best - 1e-6 and (name != "online" or (paid <= ratio * best + slack and migrate.competitive_ratio(costs, switch) >= 1.0)))))
    return spark.createDataFrame(rows, "rule string, bounded boolean")


@query("checkpoint_table", "SELECT n AS nodes, round(ln(1 - 0.01::DOUBLE) / (n * ln(1 - 0.00001::DOUBLE)), 6) AS supersteps FROM (SELECT unnest([10, 100, 1000, 10000])::BIGINT AS n)")
def checkpoint_table(spark: SparkSession, sf: str) -> DataFrame:
    rows = [(n, round(cost.checkpoint_interval(n, 1e-5, 0.01), 6)) for n in (10, 100, 1000, 10000)]
    return spark.createDataFrame(rows, "nodes long, supersteps double")


@query("restart_probability", "SELECT n AS tasks, round(1 - pow(1 - 0.0001::DOUBLE, n * 10), 9) AS alone, round(1 - pow(1 - pow(0.0001::DOUBLE, 2), n * 10), 9) AS two_kinds FROM (SELECT unnest([10, 100, 1000])::BIGINT AS n)")
def restart_probability(spark: SparkSession, sf: str) -> DataFrame:
    rows = [(n, round(cost.restart_probability(1e-4, n, 10), 9), round(cost.restart_probability(1e-4, n, 10, 2), 9)) for n in (10, 100, 1000)]
    return spark.createDataFrame(rows, "tasks long, alone double, two_kinds double")


@query("placement_survival", "SELECT * FROM (VALUES ('apart', true), ('mixed', false)) t(plan, survives)")
def placement_survival(spark: SparkSession, sf: str) -> DataFrame:
    """Whether losing a rack leaves a kind whole."""
    apart = [("join", t, t, t % 2) for t in range(4)] + [("dup", t, 4 + t, 2 + t % 2) for t in range(4)]
    mixed = [(k, t, t, t % 2) for k in ("join", "dup") for t in range(4)]
    return spark.createDataFrame([("apart", cost.survives(apart, {0})), ("mixed", cost.survives(mixed, {0}))], "plan string, survives boolean")


# Relational algebra as map-reduce.
def buyers(spark: SparkSession, sf: str) -> DataFrame:
    return graphs.table(spark, sf, "orders").select(F.col("o_custkey").alias("key"))


def sold(spark: SparkSession, sf: str) -> DataFrame:
    return graphs.table(spark, sf, "lineitem").select(F.col("l_partkey").alias("key"))


BUYERS, SOLD = "SELECT o_custkey AS key FROM orders", "SELECT l_partkey AS key FROM lineitem"
add("mr_select", lambda s, d: baselines.mr_select(graphs.table(s, d, "orders"), "o_totalprice > 300000").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_totalprice > 300000")
add("mr_project", lambda s, d: baselines.mr_project(graphs.table(s, d, "orders"), "o_custkey", "o_orderstatus"), "SELECT DISTINCT o_custkey, o_orderstatus FROM orders")
add("mr_union", lambda s, d: baselines.mr_union(buyers(s, d), sold(s, d)), f"{BUYERS} UNION {SOLD}")
add("mr_intersect", lambda s, d: baselines.mr_intersect(buyers(s, d), sold(s, d)), f"{BUYERS} INTERSECT {SOLD}")
add("mr_difference", lambda s, d: baselines.mr_difference(graphs.table(s, d, "customer").select("c_custkey"), graphs.table(s, d, "orders").where("o_totalprice > 200000").select(F.col("o_custkey").alias("c_custkey"))), "SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders WHERE o_totalprice > 200000")
add("mr_join", lambda s, d: baselines.mr_join(graphs.table(s, d, "orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), graphs.table(s, d, "customer").select("c_custkey", "c_name"), "c_custkey"), "SELECT o_custkey AS c_custkey, o_orderkey, c_name FROM orders JOIN customer ON c_custkey = o_custkey")
add("mr_group", lambda s, d: baselines.mr_group(graphs.table(s, d, "lineitem"), ["l_returnflag"], F.count("*").alias("n"), F.max("l_quantity").alias("most")), "SELECT l_returnflag, count(*) AS n, max(l_quantity) AS most FROM lineitem GROUP BY ALL")
add("hash_values", lambda s, d: graphs.table(s, d, "customer").select("c_custkey", hash32(F.col("c_custkey")).alias("h")), f"SELECT c_custkey, {sql_hash32('c_custkey')} AS h FROM customer")


# Bounded, durable and salted forms, generic map-reduce, recovery reports.
add("tc_bounded_turns", on("turn_next", lambda e: linear_closure(e, max_rounds=2).facts), f"SELECT src, dst FROM ({sql.CHAINS['turn_next']}) WHERE dst - src <= 3")
add("tc_symmetric_handoff", on("handoff", lambda e: condensed_closure(symmetrize(e)).facts), f"WITH RECURSIVE g AS ({G['handoff']}), e AS (SELECT src, dst FROM g UNION SELECT dst, src FROM g), p(x, y) AS (SELECT src, dst FROM e UNION SELECT p.x, e.dst FROM p JOIN e ON p.y = e.src) SELECT x AS src, y AS dst FROM p")
add("compose_salted_parts", on("part_dag", lambda e: compose_salted(e, e, heavy=20, salts=4).groupBy("src", "dst").agg(F.count("*").alias("m"))), f"SELECT a.src, b.dst, count(*) AS m FROM ({G['part_dag']}) a JOIN ({G['part_dag']}) b ON a.dst = b.src GROUP BY ALL")


@query("durable_turns", sql.CHAINS["turn_next"])
def durable_turns(spark: SparkSession, sf: str) -> DataFrame:
    """A closure whose rounds are stored: stopped after two rounds, then resumed."""
    from uuid import uuid4

    path, e = f"{shared_dir(spark)}/recurra-{uuid4().hex}", graphs.turn_next(spark, sf)
    step = lambda new, known: compose(new, e)
    try:
        durable.run(spark, path, lambda: e, step, ["src", "dst"], max_rounds=2)
    except RuntimeError:
        pass
    return durable.run(spark, path, lambda: e, step, ["src", "dst"])[0]


@query("mr_generic", "SELECT l_returnflag AS flag, sum(l_linenumber)::BIGINT AS total FROM lineitem GROUP BY 1")
def mr_generic(spark: SparkSession, sf: str) -> DataFrame:
    """The two-phase job with a mapper of batches that sums before the shuffle and a reducer of keys."""
    import pyarrow as pa

    def mapper(batch):
        yield pa.RecordBatch.from_pandas(batch.to_pandas().groupby("flag", as_index=False)["n"].sum(), preserve_index=False)

    def reducer(table):
        return pa.table({"flag": table.column("flag").slice(0, 1), "total": [sum(table.column("n").to_pylist())]})

    line = graphs.table(spark, sf, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linenumber").cast("long").alias("n"))
    return baselines.map_reduce(line, mapper, "flag string, n long", "flag", reducer, "flag string, total long")


LOST = f"{sql_bucket('e.dst', 4)} % 3 = 0"  # the tasks of FAILING
HOPS = f"SELECT {sql_bucket('e.dst', 4)} AS a, {sql_bucket('f.dst', 4)} AS b, count(*) AS n FROM ({G['part_dag']}) e JOIN ({G['part_dag']}) f ON e.dst = f.src WHERE {LOST} GROUP BY ALL"


@query("recovery_report_parts", f"""WITH h AS ({HOPS}), i AS (SELECT count(*) AS n FROM ({G['part_dag']}) e WHERE {LOST})
SELECT 'master' AS mode, 'rebuilt_rows' AS measure, (SELECT n FROM i)::BIGINT AS value UNION ALL SELECT 'master', 'suppressed_files', (SELECT count(*) FROM h) UNION ALL SELECT 'master', 'resent_rows', 0
UNION ALL SELECT 'recipient', 'rebuilt_rows', (SELECT n FROM i) UNION ALL SELECT 'recipient', 'dropped_files', (SELECT count(*) FROM h) UNION ALL SELECT 'recipient', 'resent_rows', (SELECT sum(n) FROM h)::BIGINT
UNION ALL SELECT 'rollback', 'steps_redone', 1 UNION ALL SELECT 'rollback', 'discarded_rows', (SELECT count(*) FROM ({G['part_dag']}))""")
def recovery_report_parts(spark: SparkSession, sf: str) -> DataFrame:
    """What each exact recovery of path counts reads again, resends, suppresses, drops or redoes for the same failures."""
    e = graphs.part_dag(spark, sf)
    rows = [(m, k, v) for m in ("recipient", "master", "rollback") for k, v in sorted(run_counting_network(e, faults=FAILING, recovery=m).recovery.items()) if not k.startswith("checkpoint")]
    return spark.createDataFrame(rows, "mode string, measure string, value long")


# Measures of the runs above.
def steps_sql(edges: str, bits_: int = 4) -> str:
    """Ledger of the two-kind network on chains whose distance is dst - src, shipped every round: (step, kind, a, b, n)."""
    one = lambda c: sql_bucket(c, bits_)
    pair_ = lambda x, y: sql_bucket(f"{x} || ',' || {y}", bits_)
    return f"""WITH p AS (SELECT src, dst, ceil(log2(dst - src))::INT AS r FROM ({edges})),
d AS (SELECT a.src, a.dst AS mid, b.dst, greatest(a.r, b.r) AS r FROM p a JOIN p b ON a.dst = b.src),
l AS (SELECT 1 AS step, 'init' AS kind, -1 AS a, {pair_('src', 'dst')} AS b, count(*) AS n FROM p WHERE r = 0 GROUP BY ALL
UNION ALL SELECT r + 2, 'join_dup', {one('mid')}, {pair_('src', 'dst')}, count(*) FROM d GROUP BY ALL
UNION ALL SELECT r + 1, 'dup_join', {pair_('src', 'dst')}, {one('src')}, count(*) FROM p GROUP BY ALL
UNION ALL SELECT r + 1, 'dup_join', {pair_('src', 'dst')}, {one('dst')}, count(*) FROM p WHERE {one('src')} <> {one('dst')} GROUP BY ALL),
ledger AS (SELECT step::INT AS step, kind, a, b, sum(n)::BIGINT AS n FROM l GROUP BY ALL)"""


TURN_LEDGER = steps_sql(sql.CHAINS["turn_next"])
add("files_per_round", lambda s, d: cost.files_per_step(run_pair_network(graphs.turn_next(s, d)).ledger), f'{TURN_LEDGER} SELECT step, kind, count(*) AS files, sum(n)::BIGINT AS "rows" FROM ledger GROUP BY ALL')
add("idle_orders", lambda s, d: cost.idle(run_pair_network(graphs.turn_next(s, d)).ledger), f"{TURN_LEDGER}, t AS (SELECT step, kind, b, sum(n) AS n FROM ledger GROUP BY ALL), m AS (SELECT step, kind, (max(n) * count(*) - sum(n))::BIGINT AS idle FROM t GROUP BY ALL) SELECT step, sum(idle)::BIGINT AS idle FROM m GROUP BY step")


add("node_files_per_round", lambda s, d: cost.files_per_step(run_pair_network(graphs.turn_next(s, d), nodes=4).ledger), f'{TURN_LEDGER}, n AS (SELECT step, kind, CASE WHEN a < 0 THEN a ELSE a % 4 END AS a, b % 4 AS b, sum(n) AS n FROM ledger GROUP BY ALL) SELECT step, kind, count(*) AS files, sum(n)::BIGINT AS "rows" FROM n GROUP BY ALL')


@query("round_log_events", f"""WITH p AS (SELECT a.g, a.k AS i, b.k AS j, ceil(log2(b.k - a.k))::INT AS r FROM {RANKED} a JOIN {RANKED} b ON a.g = b.g AND a.k < b.k),
c AS (SELECT greatest(ceil(log2(d1)), ceil(log2(d2)))::INT + 1 AS round, d1 + d2 AS d, m FROM (SELECT unnest(range(1, 400)) AS d1), (SELECT unnest(range(1, 400)) AS d2), (SELECT j - i AS w, count(*) AS m FROM p GROUP BY 1) WHERE w = d1 + d2),
f AS (SELECT r AS round, count(*) AS fresh FROM p GROUP BY r)
SELECT f.round, CASE WHEN f.round = 0 THEN f.fresh ELSE (SELECT sum(m)::BIGINT FROM c WHERE c.round = f.round) END AS candidates, f.fresh FROM f""")
def round_log_events(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates with their multiplicity and new facts of the rounds of the nonlinear closure, but the last, empty one."""
    log = nonlinear_closure(graphs.event_next(spark, sf)).log.to_df(spark)
    return log.where("fresh > 0").select("round", "candidates", "fresh")


@query("policy_rows", f"""{steps_sql(sql.CHAINS['turn_next'], 2)}, r AS (SELECT sum(n)::BIGINT AS "rows" FROM ledger)
SELECT policy, true AS same_facts, "rows" FROM r, (SELECT unnest(['rounds', 'filesize', 'globaltotal', 'minpacket']) AS policy)""")
def policy_rows(spark: SparkSession, sf: str) -> DataFrame:
    """Delivery policies on one graph: facts and rows shipped are those of shipping every round; only the files differ."""
    e = graphs.turn_next(spark, sf)
    runs = {name: run_pair_network(e, 2, 2, policy=p) for name, p in (POLICIES | {"minpacket": MinPacket(Rounds(), 4)}).items() if name in ("rounds", "filesize", "globaltotal", "minpacket")}
    base = runs["rounds"].facts
    out = [(n, r.facts.count() == base.count() and r.facts.exceptAll(base).isEmpty(), sum(x[4] for x in r.ledger_rows)) for n, r in runs.items()]
    return spark.createDataFrame(out, "policy string, same_facts boolean, rows long")
