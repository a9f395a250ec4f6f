"""Programs: reading, refusals, evaluation in every mode, rewritings, shares."""

import pytest
from pyspark.sql import functions as F

from recurra.datalog import analyze, evaluate, ir, shares
from recurra.sources import graphs

CHAIN = ir.parse("H(X, Y) if Q(X, Z), R(Z, W), S(W, Y).").rules[0]


@pytest.fixture(scope="module")
def parts(spark, sf):
    return graphs.part_dag(spark, sf).cache()


@pytest.mark.parametrize("kind,count", [("left", 188), ("right", 180), ("nonlinear", 290)])
def test_closure_programs(parts, kind, count):
    r = evaluate.evaluate(ir.parse(evaluate.TRANSITIVE[kind]), {"E": parts})
    assert r.facts["P"].count() == 312 and r.derivations - 172 == count
    assert evaluate.count_derivations(ir.parse(evaluate.TRANSITIVE[kind]), {"E": parts}) == {0: 172, 1: count}


@pytest.mark.parametrize(
    "text,error",
    [
        ("P(X, Y) if E(X, Z).", "unsafe"),
        ("P(X) if E(X, Y), not P(Y).", "not stratified"),
        ("P(X, Y) if E(X, Y). P(X) if E(X, X).", "terms"),
        ("P(X) if not E(X, X).", "unsafe"),
        ("P(X, Y) if E(X Y).", "expected"),
        ("P(X; Y).", "cannot read"),
    ],
)
def test_refusals(text, error):
    with pytest.raises(ir.ProgramError, match=error):
        analyze.analyze(ir.parse(text))


def test_bag_counts_and_cycles(spark, parts):
    p = ir.parse(evaluate.TRANSITIVE["left"])
    assert int(evaluate.evaluate(p, {"E": parts}, "bag").facts["P"].selectExpr("sum(m)").first()[0]) == 377
    ring = spark.createDataFrame([(1, 2), (2, 1)], "src long, dst long")
    bounded = evaluate.evaluate(p, {"E": ring}, "bag", max_rounds=3).facts["P"]
    assert int(bounded.selectExpr("sum(m)").first()[0]) == 8


def test_bag_of_nonlinear_counts_proofs(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (3, 4)], "src long, dst long")
    got = {(r.a0, r.a1): int(r.m) for r in evaluate.evaluate(ir.parse(evaluate.TRANSITIVE["nonlinear"]), {"E": e}, "bag").facts["P"].collect()}
    assert got == {(1, 2): 1, (2, 3): 1, (3, 4): 1, (1, 3): 1, (2, 4): 1, (1, 4): 2}


def test_terms_guards_negation(spark):
    e = spark.createDataFrame([(1, 1), (1, 2), (2, 3), (5, 4)], "src long, dst long")
    run = lambda text, name: {tuple(r) for r in evaluate.evaluate(ir.parse(text), {"E": e}).facts[name].collect()}
    assert run("L(X) if E(X, X).", "L") == {(1,)}
    assert run("T(Y) if E(1, Y).", "T") == {(1,), (2,)}
    assert run("U(X, Y) if E(X, Y), {X > Y}.", "U") == {(5, 4)}
    assert run("B(X) if E(X, Y). L(Y) if E(X, Y), not B(Y).", "L") == {(3,), (4,)}
    assert run("D(X, Y + 10) if E(X, Y), {X = 2}.", "D") == {(2, 13)}


def test_aggregate_in_recursion(spark):
    e = spark.createDataFrame([(1, 2, 5), (2, 3, 5), (1, 3, 20), (3, 1, 1)], "src long, dst long, w long")
    p = ir.parse("D(X, Y, min W) if E(X, Y, W). D(X, Y, min A + B) if D(X, Z, A), E(Z, Y, B).")
    got = {(r.a0, r.a1): r.a2 for r in evaluate.evaluate(p, {"E": e}).facts["D"].collect()}
    assert got[(1, 3)] == 10 and got[(1, 1)] == 11 and got[(2, 2)] == 11


def test_strata_and_classes():
    p = ir.parse("O(X, Y) if E(X, Y). O(X, Y) if V(X, Z), E(Z, Y). V(X, Y) if O(X, Z), E(Z, Y). N(X) if E(X, Y), not O(X, X).")
    a = analyze.analyze(p)
    assert a.strata == (("O", "V"), ("N",)) and a.mutual and set(a.kind.values()) == {"nonrecursive", "linear"}
    assert analyze.fringe_class(p)[0] == "polynomial"
    wide = ir.parse("P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), E(Z, W), P(W, Y).")
    assert analyze.fringe_class(wide)[0] == "polynomial" and analyze.is_chain_rule(wide.rules[1])
    assert analyze.fringe_class(ir.parse("P(X, Y) if E(X, Y). P(X, Y) if A(X, Z), P(Z, W), P(W, V), B(V, Y)."))[0] == "unknown"
    assert [ages for _, ages in analyze.delta_rules(wide.rules[1], {"P"})] == [("new", "all", "all"), ("old", "all", "new")]


def test_conversion(spark, parts):
    for kind in ("left", "right"):
        p = analyze.to_nonlinear(ir.parse(evaluate.TRANSITIVE[kind]))
        assert "nonlinear" in analyze.analyze(p).kind.values()
        assert evaluate.evaluate(p, {"E": parts}).facts["P"].count() == 312
    start = spark.createDataFrame([(parts.first().src, 7)], "a long, b long")
    flow = "T(X, Y) if A(X, Y). T(X, Y) if E(X, Z), T(Z, Y)."
    one, two = (evaluate.evaluate(q, {"E": parts, "A": start}).facts["T"] for q in (ir.parse(flow), analyze.to_nonlinear(ir.parse(flow))))
    assert {tuple(r) for r in one.collect()} == {tuple(r) for r in two.collect()}
    with pytest.raises(ir.ProgramError, match="no conversion"):
        analyze.to_nonlinear(ir.parse("G(X, Y) if E(Z, X), E(Z, Y). G(X, Y) if E(U, X), G(U, V), E(V, Y)."))


def test_fringe_and_contraction(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(1, 9)], "src long, dst long")
    p = ir.parse(evaluate.TRANSITIVE["nonlinear"])
    f = evaluate.proof_fringe(p, {"E": e})["P"].collect()
    assert len(f) == 36 and all(r.leaves == r.a1 - r.a0 for r in f) and max(r.height for r in f) == 4
    got, stages = evaluate.evaluate_contract(p, {"E": e}, "P")
    assert got.count() == 36 and stages <= 3
    with pytest.raises(ir.ProgramError, match="implication"):
        evaluate.evaluate_contract(p, {"E": e}, "P", cap=3)


def test_shares(spark, sf):
    t = graphs.three_way(spark, sf)
    sizes = {k: v.count() for k, v in t.items()}
    five_twenty = {"Z": 5, "W": 20}
    assert shares.replication(CHAIN, five_twenty) == {"Q": 20, "R": 1, "S": 5}
    assert shares.shipped(CHAIN, five_twenty, sizes) == 33_586
    assert sum(shares.route(t[a.name], a, five_twenty).count() for a in CHAIN.body) == 33_586
    assert shares.evaluate_rule(CHAIN, t, five_twenty).count() == 1_141
    assert shares.evaluate_rule(CHAIN, t, five_twenty, distinct=False).count() == 2_425
    assert evaluate.evaluate(ir.checked(analyze.binarize(CHAIN)), t).facts["H"].count() == 1_141
    best, cost = shares.optimize(CHAIN, sizes, 100)
    assert cost == min(w * sizes["Q"] + sizes["R"] + z * sizes["S"] for z, w in ((z, 100 // z) for z in (1, 2, 4, 5, 10, 20, 25, 50, 100)))


def test_words_between_recursive_atoms():
    rule = ir.parse("P(X, Y) if A(X, Z), P(Z, W), B(W, V), P(V, Y).").rules[0]
    assert analyze.words_between(rule) == [("A",), ("B",), ()]
    assert analyze.chain_fringe(rule)[0] == "polynomial"


def test_guards_keep_their_variables(spark):
    rule = ir.parse("H(X, Y) if Q(X, Z), R(Z, W), S(W, Y), {abs(Z-Y)<3}.").rules[0]
    tables = {k: spark.createDataFrame(v, "a long, b long") for k, v in {"Q": [(1, 2), (1, 9)], "R": [(2, 5), (9, 5)], "S": [(5, 4), (5, 11)]}.items()}
    parts = evaluate.evaluate(ir.checked(analyze.binarize(rule)), tables).facts["H"]
    whole = evaluate.evaluate(ir.checked((rule,)), tables).facts["H"]
    assert {tuple(r) for r in parts.collect()} == {tuple(r) for r in whole.collect()} == {(1, 4), (1, 11)}


def test_disjunction_in_recursion(spark, parts):
    flags = evaluate.evaluate(ir.parse("D(X, Y, or 0) if E(X, Y). D(X, Y, or 1) if E(X, Z), E(Z, Y). D(X, Y, or W) if D(X, Z, W), E(Z, Y)."), {"E": parts}).facts["D"]
    from recurra.closure.methods import linear_closure

    known, two = linear_closure(parts).facts, parts.alias("a").join(parts.alias("b"), F.col("a.dst") == F.col("b.src")).select(F.col("a.src"), F.col("b.dst"))
    longer = two.union(two.alias("t").join(known.alias("k"), F.col("t.dst") == F.col("k.src")).select(F.col("t.src"), F.col("k.dst"))).distinct()
    assert {tuple(r) for r in flags.where("a2 = 1").select("a0", "a1").collect()} == {tuple(r) for r in longer.collect()} and flags.count() == known.count()
