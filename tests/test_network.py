"""Task networks, costs, recovery, endgame, prefix stores, migration, supersteps, streams."""

import random

import pytest
from pyspark.sql import functions as F

from recurra import bsp, endgame, iterate, migrate, prefix
from recurra.closure.methods import doubling_closure, nonlinear_closure
from recurra.functions.hashing import bucket, hash32
from recurra.network import cost
from recurra.network.policies import Fault, FileSize, GlobalTotal, Interval, MinPacket, Rounds, SenderTotal
from recurra.network.tasks import run_counting_network, run_fused_network, run_pair_network
from recurra.sources import graphs


@pytest.fixture(scope="module")
def turns(spark, sf):
    return graphs.turn_next(spark, sf).cache()


@pytest.fixture(scope="module")
def wanted(turns):
    return {tuple(r) for r in doubling_closure(turns).facts.collect()}


def test_channels_and_volume(turns, wanted):
    run = run_pair_network(turns)
    assert {tuple(r) for r in run.facts.collect()} == wanted
    by = {r.kind: r.rows for r in cost.channel_report(run.ledger).collect()}
    two = run.facts.where(bucket(F.col("src"), 4) != bucket(F.col("dst"), 4)).count()
    assert by == {"init": 67, "join_dup": 276, "dup_join": 191 + two}
    volume = cost.data_volume(run.ledger).first()[0]
    assert 67 + 276 <= volume <= 3 * (67 + 276) and cost.volume_ratio(run.ledger, 67 + 276) == volume / 343
    floor, more = (cost.data_volume(run.ledger, "bytes", 100, m).first()[0] for m in ("floor", "additive"))
    assert volume * 16 < floor < more == volume * 16 + 100 * len(run.ledger_rows)


@pytest.mark.parametrize("policy", [FileSize(4), SenderTotal(20), Interval(2), GlobalTotal(100), MinPacket(Rounds(), 3)], ids=lambda p: type(p).__name__)
def test_policies_do_not_change_the_result(turns, wanted, policy):
    assert {tuple(r) for r in run_pair_network(turns, 1, 1, policy=policy).facts.collect()} == wanted


@pytest.mark.parametrize("mode", ["idempotent", "master", "recipient", "rollback", "restart"])
def test_recovery(turns, wanted, mode):
    faults = [Fault(2, "dup", 0, 1.0), Fault(3, "join", 1, 0.5)]
    run = run_pair_network(turns, 1, 1, faults=faults, recovery=mode)
    assert {tuple(r) for r in run.facts.collect()} == wanted
    told = {"idempotent": "resent_rows", "master": "suppressed_files", "recipient": "dropped_files", "rollback": "steps_redone", "restart": "steps_redone"}
    assert run.recovery[told[mode]] > 0
    if mode in ("idempotent", "master", "recipient"):
        assert run.recovery["rebuilt_rows"] > 0  # the failed tasks' memories came from their senders' files
    again = [r for r in run.ledger_rows if r[5]]
    assert bool(again) == (mode in ("idempotent", "master", "recipient"))


@pytest.mark.parametrize("mode", ["idempotent", "master", "recipient"])
def test_recovery_of_late_and_repeated_failures(turns, wanted, mode):
    faults = [Fault(2, "join", 0, 0.0), Fault(3, "join", 0, 0.0), Fault(3, "dup", 1, 0.0), Fault(3, "dup", 0, 0.5)]
    assert {tuple(r) for r in run_pair_network(turns, 1, 1, faults=faults, recovery=mode, policy=Interval(2) if mode == "master" else None).facts.collect()} == wanted


def test_counting_needs_exact_recovery(spark, sf):
    e = graphs.part_dag(spark, sf)
    faults = [Fault(2, "count", t, 1.0) for t in range(4)]
    total = lambda mode: int(run_counting_network(e, 2, faults=faults, recovery=mode).facts.agg(F.sum("m")).first()[0])
    assert [total(m) for m in ("recipient", "master", "rollback")] == [377] * 3
    assert total("unsafe") > 377
    for mode in ("recipient", "master"):  # without its list neither recovers
        assert int(run_counting_network(e, 2, faults=faults, recovery=mode, lists=False).facts.agg(F.sum("m")).first()[0]) > 377
    half = [Fault(2, "count", 1, 0.5), Fault(3, "count", 2, 0.0), Fault(3, "count", 1, 1.0)]
    for mode in ("recipient", "master", "rollback"):
        run = run_counting_network(e, 2, faults=half, recovery=mode)
        assert int(run.facts.agg(F.sum("m")).first()[0]) == 377
        assert mode == "rollback" and run.recovery["discarded_rows"] > 0 or run.recovery["rebuilt_rows"] > 0
    assert int(iterate.count_paths(e).agg(F.sum("m")).first()[0]) == 377


def test_one_kind_of_task(turns, wanted):
    run = run_fused_network(turns, 2)
    assert {tuple(r) for r in run.facts.collect()} == wanted and run.recovery["self_rows"] > 0


def test_failure_arithmetic():
    assert cost.checkpoint_interval(1000, 1e-5, 0.01) == pytest.approx(1.005, abs=1e-3)
    assert cost.checkpoint_interval(100, 1e-5, 0.01) > cost.checkpoint_interval(1000, 1e-5, 0.01)
    assert cost.restart_probability(1e-4, 1000, 10, 2) < 1e-3 < cost.restart_probability(1e-4, 1000, 10)
    assert cost.expected_runs(0.01, 100) == pytest.approx(2.73, abs=0.01)
    assert cost.min_tasks(1001, 100) == 11 and cost.file_count(10) == 100 and cost.file_count(10, nodes=3) == 9 and cost.file_count(10, hubs=2) == 40
    apart = [("join", 0, 0, 0), ("join", 1, 1, 1), ("dup", 0, 2, 2), ("dup", 1, 3, 3)]
    assert cost.survives(apart, {0, 1}) and not cost.survives(apart, {0, 2})


@pytest.mark.parametrize("technique", ["fewer", "hubs", "switch"])
def test_endgame(turns, wanted, technique):
    assert {tuple(r) for r in endgame.closure(turns, technique, 50).facts.collect()} == wanted


def test_endgame_reaches_the_joins(spark, turns, wanted):
    for caps, ways in (((200, 300), ["local"]), ((0, 60), ["shuffle", "broadcast"])):
        run = endgame.closure(turns, "switch", cap=caps[0], broadcast_cap=caps[1])
        assert {tuple(r) for r in run.facts.collect()} == wanted and [r["way"] for r in run.log.rows][1 : 1 + len(ways)] == ways
    dealt = endgame.Hubs(2).deliver(turns, "dst", 3)
    plan = endgame.meet(dealt, endgame.cut(turns).repartition(3, "src"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning") == plan.count(", 3), REPARTITION_BY_NUM") == 2 and dealt.count() == turns.count()


def test_tasks_follow_the_measured_load(turns, wanted):
    run, trace = migrate.run(turns, (8, 4, 2), per_file=0.5, move_cost=0.01)
    assert {tuple(r) for r in run.facts.collect()} == wanted and [t["rows"] for t in trace] == [r["fresh"] for r in run.log.rows][: len(trace)]
    assert all(t["tasks"] in (8, 4, 2) for t in trace) and migrate.what_if([4, 1, 0, 3], (4, 2, 1), 1.0) == [20.0, 9.0, 9.0]


def test_least_tasks_follow_the_skew(spark):
    rows = spark.range(1000).select(F.when(F.col("id") < 600, 7).otherwise(F.col("id")).alias("k"))
    assert cost.min_prefix_tasks(rows, "k", 500) is None and cost.min_tasks(1000, 500) == 2
    n = cost.min_prefix_tasks(rows, "k", 650)
    assert n and max(r["count"] for r in rows.groupBy(bucket(F.col("k"), n.bit_length() - 1)).count().collect()) <= 650


def test_endgame_choices(spark, turns, wanted):
    assert endgame.FewerNodes(100).partitions(350) == 4 and endgame.FewerNodes(100).partitions(0) == 1
    assert [endgame.switch(n, 100, 10) for n in (5, 50, 500)] == ["local", "broadcast", "shuffle"]
    rest = {tuple(r) for r in endgame.finish_local(turns, turns).collect()}
    assert rest | {tuple(r) for r in turns.collect()} == wanted and endgame.finish_local(turns, turns, cap=3) is None
    assert endgame.curve(nonlinear_closure(turns))[-1] == 0


def test_prefix_store(spark, tmp_path):
    rows = spark.range(500).select(F.col("id").alias("k"), (F.col("id") * 3).alias("v"))
    store = prefix.Store.write(rows, "k", 3, str(tmp_path / "s"))
    split, merged = store.split(), store.merge()
    for s, bits in ((store, 3), (split, 4), (merged, 2), (split.merge(), 3)):
        got = {(r.k, r.task) for r in s.read_all().collect()}
        assert got == {(r.k, r.t) for r in rows.select("k", bucket(F.col("k"), bits).alias("t")).collect()}
        one = min(s.tasks)
        assert {r.k for r in s.read(one).collect()} == {k for k, t in got if t == one}
    assert split.merge().tasks == store.tasks and prefix.split_cost(store)["rows_moved"] == 0 == prefix.merge_cost(store)["rows_moved"]
    hot, load = 3, store.load()
    assert load == {r.t: r.n for r in rows.groupBy(bucket(F.col("k"), 3).alias("t")).agg(F.count("*").alias("n")).collect()}
    one = store.split_one(hot)
    sizes = one.load()
    assert sizes[hot] + sizes[hot + 8] == load[hot] and {t: n for t, n in sizes.items() if t % 8 != hot} == {t: n for t, n in load.items() if t != hot}
    assert one.merge_two(hot, hot + 8).tasks == store.tasks and store.merge_two(2, 3).load()[2] == load[2] + load[3]
    with pytest.raises(ValueError):
        store.merge_two(1, 3)
    wrong = store.split_one(hot)  # rows come through the manifest: a piece that is missing is missed
    wrong.tasks[hot] = []
    assert wrong.read_all().count() == 500 - sizes[hot]
    assert prefix.levels(200) == 1 and prefix.levels(257) == 2 and prefix.levels(10**9) == 4
    h = [r.h for r in store.read(max(store.tasks)).collect()]
    assert h == sorted(h)


def test_interleaved_bits(spark):
    df = spark.range(40).select(F.col("id").alias("z"), (F.col("id") * 7).alias("w"))
    both = prefix.expand(df, "zwz", {"z": "z", "w": "w"})
    assert both.count() == 40
    some = prefix.expand(df, "zwz", {"z": "z"})
    assert some.count() == 80 and both.join(some, ["z", "w", "task"]).count() == 40
    h = {r.z: (r.a, r.b) for r in df.select("z", hash32(F.col("z")).alias("a"), hash32(F.col("w")).alias("b")).collect()}
    assert all(r.task == (h[r.z][0] >> 31) * 4 + (h[r.z][1] >> 31) * 2 + (h[r.z][0] >> 30 & 1) for r in both.collect())
    assert prefix.split_atom(some, "zwz", "w", {"z": "z"}).count() == 160 and prefix.split_atom(some, "zwz", "z", {"z": "z"}).count() == 80


def test_work_function_ratio():
    rng = random.Random(3)
    switch = migrate.switch_matrix((64, 32, 16, 8), 1000, 0.01)
    traces = [[[rng.random() * 20 for _ in switch] for _ in range(60)] for _ in range(20)]
    k = len(switch)
    adversary, rule = [], migrate.WorkFunction(switch)
    for _ in range(80):
        at = rule.at
        costs = [10.0 if s == at else 0.0 for s in range(k)]
        adversary.append(costs)
        rule.step(costs)
    for t in [*traces, adversary]:
        best = migrate.cost_of(migrate.offline(t, switch), t, switch)
        slack = (2 * k - 1) * max(map(max, switch))
        assert best <= migrate.cost_of(migrate.static(t, switch), t, switch) + 1e-9 and best <= migrate.cost_of(migrate.greedy(t, switch), t, switch) + 1e-9
        assert migrate.cost_of(migrate.online(t, switch), t, switch) <= (2 * k - 1) * best + slack


def test_supersteps_and_rollback(spark, sf):
    e = graphs.copy_cluster(spark, sf)
    plain, thrown = bsp.least_labels(e), bsp.least_labels(e, faults=[2], checkpoint_every=1)
    assert {tuple(r) for r in plain.vertices.collect()} == {tuple(r) for r in thrown.vertices.collect()}


def test_pagerank_sums_to_one(spark, sf):
    r = iterate.pagerank(graphs.page_links(spark, sf), rounds=30, tol=1e-6)
    assert r.agg(F.sum("rank")).first()[0] == pytest.approx(1.0)


def test_stream_equals_batch(spark, sf, turns, wanted, tmp_path):
    from recurra.streaming.closure import GrowingClosure

    for k in range(3):
        turns.where(F.floor(F.col("src") / 100) % 3 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    grown = GrowingClosure(spark, str(tmp_path / "out"))
    grown.follow(str(tmp_path / "in"), str(tmp_path / "state"))
    assert {tuple(r) for r in grown.read().collect()} == wanted
    assert grown.add(turns, 0) == 0
    late = spark.createDataFrame([(10**6, 10**6 + 1), (10**6 + 1, 10**6 + 2)], "src long, dst long")
    assert grown.add(late, 99) == 3 and grown.read().count() == len(wanted) + 3
