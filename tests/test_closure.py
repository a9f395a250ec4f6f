"""Closure methods on micro graphs with known values, against each other and against the serial closure."""

import random

import pytest
from pyspark.sql import functions as F

from recurra.baselines import iterated_passes, serial_closure
from recurra.closure import derivations
from recurra.closure.methods import balanced_closure, distances, doubling_closure, linear_closure, naive_closure, nonlinear_closure, reach_from
from recurra.closure.strong import auto, condensed_closure, strong_components
from recurra.model import EDGE, edge_set, nodes
from recurra.operators.components import components
from recurra.sources import graphs

# Edges, closure pairs, derivations left, right, nonlinear, doubling with and without identity pairs.
chain = lambda n: [(i, i + 1) for i in range(1, n)]
MICRO = {
    "single": ([(1, 2)], 1, 0, 0, 0, 1, 0),
    "loop": ([(1, 1)], 1, 1, 1, 1, 0, 0),
    "two_cycle": ([(1, 2), (2, 1)], 4, 4, 4, 8, 4, 2),
    "chain8": (chain(8), 28, 21, 21, 56, 38, 21),
    "chain9": (chain(9), 36, 28, 28, 84, 49, 28),
    "diamond": ([(1, 2), (1, 3), (2, 4), (3, 4)], 5, 2, 2, 2, 7, 2),
    "shortcut": ([*chain(4), (1, 4)], 6, 3, 3, 4, 9, 3),
    "cycle5": ([*chain(5), (5, 1)], 25, 25, 25, 125, 50, 35),
    "star_out": ([(0, i) for i in range(1, 11)], 10, 0, 0, 0, 10, 0),
    "hub": ([(i, 0) for i in range(1, 11)] + [(0, i) for i in range(11, 21)], 120, 100, 100, 100, 220, 100),
    "K4": ([(a, b) for a in range(4) for b in range(4) if a != b], 16, 48, 48, 64, 48, 36),
    "lasso": ([(1, 2), (2, 3), (3, 4), (4, 2), (4, 5)], 16, 16, 16, 48, 27, 16),
    "two_parts": ([(1, 2), (2, 3), (10, 11)], 4, 1, 1, 1, 5, 1),
    "loop_chain": ([(1, 1), (1, 2), (2, 3)], 4, 4, 3, 4, 4, 1),
}


def frame(spark, edges):
    return spark.createDataFrame(edges, "src long, dst long")


@pytest.fixture(scope="module")
def together(spark):
    """All micro graphs side by side."""
    return frame(spark, [(1000 * k + a, 1000 * k + b) for k, (e, *_) in enumerate(MICRO.values()) for a, b in e])


@pytest.fixture(scope="module")
def wanted(together):
    return serial_closure(together)


def pairs(df):
    rows = [(r.src, r.dst) for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


METHODS = {
    "left": (linear_closure, 1), "right": (lambda e: linear_closure(e, "right"), 2), "nonlinear": (nonlinear_closure, 3), "doubling": (doubling_closure, 5),
    "balanced": (balanced_closure, None), "naive": (naive_closure, None), "condensed": (condensed_closure, None), "condensed_closure": (lambda e: condensed_closure(e, "nonlinear", "closure"), None),
    "passes": (iterated_passes, None), "auto": (lambda e: auto(e)[1], None),
}


@pytest.mark.parametrize("name", METHODS)
def test_methods_agree(together, wanted, name):
    method, column = METHODS[name]
    run = method(together)
    assert pairs(run.facts) == wanted
    assert len(wanted) == sum(m[1] for m in MICRO.values())
    if column:
        assert run.log.derivations == sum(m[column + 1] for m in MICRO.values())


def test_doubling_counts_identity_joins(together):
    run = doubling_closure(together)
    assert derivations.of_run(run, include_identity=True) == sum(m[5] for m in MICRO.values())
    assert derivations.of_run(run) == sum(m[6] for m in MICRO.values())
    assert derivations.doubling(together).first()[0] == sum(m[5] for m in MICRO.values())


def test_formulas(together):
    closed = doubling_closure(together).facts
    got = [f(together, closed).first()[0] for f in (derivations.left_linear, derivations.right_linear, derivations.nonlinear)]
    assert got == [sum(m[k] for m in MICRO.values()) for k in (2, 3, 4)]
    assert derivations.basis(together).first()[0] == sum(len(m[0]) for m in MICRO.values())
    assert got[2] >= got[0] and got[2] >= got[1]


def test_long_chain_needs_few_rounds(spark):
    run = doubling_closure(frame(spark, chain(1001)))
    assert run.facts.count() == 500_500 and run.log.rounds == 10
    assert derivations.of_run(run) == 499_500 and derivations.of_run(run, True) == 508_487


def test_rounds_and_levels(spark, sf):
    e = graphs.turn_next(spark, sf)
    runs = {n: m(e) for n, m in (("left", linear_closure), ("nonlinear", nonlinear_closure), ("doubling", doubling_closure), ("balanced", balanced_closure))}
    assert {n: r.log.rounds for n, r in runs.items()} == {"left": 7, "nonlinear": 4, "doubling": 3, "balanced": 4}
    d = {(r.src, r.dst): r.dist for r in distances(e).collect()}
    for k, (level, _) in enumerate(runs["doubling"].levels.parts):
        assert all(2**k <= d[p] < 2 ** (k + 1) or (k == 0 and d[p] == 1) for p in pairs(level))


def test_edge_cases(spark):
    empty = frame(spark, [])
    for m in (linear_closure, nonlinear_closure, doubling_closure, balanced_closure, condensed_closure):
        assert m(empty).facts.count() == 0
    assert strong_components(empty).count() == 0 and components(empty).count() == 0 and distances(empty).count() == 0
    wide = frame(spark, [(-5, 2**63 - 1), (-5, 2**63 - 1)])
    assert pairs(doubling_closure(wide).facts) == {(-5, 2**63 - 1)}
    with pytest.raises(Exception, match="null dst"):
        edge_set(spark.createDataFrame([(1, None)], "src long, dst long")).collect()
    with pytest.raises(ValueError):
        linear_closure(empty, "middle")


def test_bounded_and_reflexive(spark):
    e = frame(spark, chain(9))
    assert linear_closure(e, max_rounds=2).facts.count() == 8 + 7 + 6
    assert doubling_closure(e, reflexive=True).facts.count() == 36 + 9
    got = linear_closure(e, "right", sources=spark.createDataFrame([(7,)], "node long")).facts
    assert pairs(got) == {(7, 8), (7, 9)}
    assert {r.node for r in reach_from(e, spark.createDataFrame([(7,), (8,)], "node long")).collect()} == {8, 9}
    assert distances(e, max_depth=3).agg(F.max("dist")).first()[0] == 3


@pytest.mark.parametrize("method", ["forward_backward", "closure"])
def test_strong_components(together, wanted, method):
    low = {}
    for a, b in wanted:
        if (b, a) in wanted:
            low[a] = min(low.get(a, a), b)
    got = {r.node: r.component for r in strong_components(together, method).collect()}
    ends = {x for e in together.collect() for x in (e.src, e.dst)}
    assert got == {x: low.get(x, x) for x in ends}


def test_components(together):
    got = {r.node: r.component for r in components(together).collect()}
    parent = {x: x for x in got}
    for r in together.collect():
        a, b = r.src, r.dst
        while parent[a] != a:
            a = parent[a]
        while parent[b] != b:
            b = parent[b]
        parent[max(a, b)] = min(a, b)

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    assert got == {x: root(x) for x in got}


def test_plan_has_no_cartesian_product(spark, sf):
    from recurra.closure.methods import compose

    e = graphs.part_dag(spark, sf)
    text = compose(e, e)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text


def test_salted_composition(spark):
    from recurra.closure.methods import compose, compose_salted

    e = frame(spark, [*MICRO["hub"][0], *[(a + 100, b + 100) for a, b in MICRO["diamond"][0]]])
    plain, salted = (sorted(tuple(r) for r in f.collect()) for f in (compose(e, e), compose_salted(e, e, heavy=50, salts=3)))
    assert plain == salted and len(plain) == 102


def test_durable_fixpoint_resumes(spark, sf, tmp_path):
    from recurra.closure.methods import compose
    from recurra.runtime import durable

    e, path = graphs.turn_next(spark, sf), str(tmp_path / "run")
    step = lambda new, known: compose(new, e)
    with pytest.raises(RuntimeError):
        durable.run(spark, path, lambda: e, step, ["src", "dst"], max_rounds=3)
    assert durable.committed(spark, path) == [0, 1, 2, 3]
    facts, made = durable.run(spark, path, lambda: e, step, ["src", "dst"])
    assert facts.count() == 191 and made == 4
    assert durable.run(spark, path, lambda: e, step, ["src", "dst"])[1] == 0
    assert [r.facts for r in durable.sizes(spark, path).collect()][-1] == 0


def test_strong_components_of_long_tails_and_cycles(spark):
    rng = random.Random(8)
    edges = [(k + 1, k) for k in range(40)] + [(100 + k, 100 + (k + 1) % 30) for k in range(30)] + [(200, 101), (105, 300), (300, 301), (301, 300), (301, 40)]
    edges += [(500 + rng.randrange(40), 500 + rng.randrange(40)) for _ in range(60)]
    df = spark.createDataFrame(sorted(set(edges)), "src long, dst long")
    got, want = ({tuple(r) for r in strong_components(df, m).collect()} for m in ("forward_backward", "closure"))
    assert got == want


def test_packed_search_and_counts_agree_with_rounds(spark):
    """Cycles, chains, loops and lone components: searches in tasks, one task's components and counts, against relational rounds."""
    edges = [(k, k + 1) for k in range(1, 12)] + [(5, 2), (12, 9), (30, 31), (31, 30), (31, 20), (40, 40), (-5, 9)]
    df, fixed = spark.createDataFrame(edges, EDGE), lambda rows: sorted(tuple(r) for r in rows.collect())
    assert fixed(distances(df)) == fixed(distances(df, nodes(df)))
    assert fixed(distances(df, max_depth=3)) == fixed(distances(df, nodes(df), 3))
    parts = fixed(strong_components(df, serial=0))
    assert parts == fixed(strong_components(df)) == fixed(strong_components(df, "closure")) == fixed(strong_components(df, "closure", most=0))
    closed = doubling_closure(df).facts
    assert fixed(condensed_closure(df).facts) == fixed(closed)
    for count in (derivations.left_linear, derivations.right_linear, derivations.nonlinear):
        assert fixed(count(df)) == fixed(count(df, closed))


def test_dense_cycles_need_no_pairs_of_nodes(spark, monkeypatch):
    """On one cycle of many nodes, counts and components must not form the closure."""
    from recurra.closure import methods, strong

    for module in (methods, strong):
        monkeypatch.setattr(module, "compose", None, raising=False)  # of the closures by rounds
    df = spark.range(1000).selectExpr("id as src", "(id + 1) % 1000 as dst")
    assert derivations.nonlinear(df).first()[0] == 10**9
    assert {r.component for r in strong_components(df, "closure").collect()} == {0}
    assert condensed_closure(df).facts.count() == 10**6 and distances(df).count() == 999_000
