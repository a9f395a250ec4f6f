"""Evaluation of programs as DataFrame plans: a join per rule, a union and a difference per predicate, a round per action."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurra.closure.methods import doubling_closure
from recurra.datalog.analyze import analyze, delta_rules
from recurra.datalog.ir import Atom, Const, Expr, Program, ProgramError, Rule, Var
from recurra.model import COUNT
from recurra.operators.components import components
from recurra.runtime.loop import Levels, RoundLog, advance
from recurra.runtime.storage import cut

GUARD = 10_000


@dataclass
class Result:
    """Derived predicates as DataFrames with columns a0, a1, ..., and a log per predicate."""

    facts: dict[str, DataFrame]
    logs: dict[str, RoundLog] = field(default_factory=dict)

    @property
    def derivations(self) -> int:
        return sum(row["candidates"] for log in self.logs.values() for row in log.rows)


def columns(arity: int) -> list[str]:
    return [f"a{i}" for i in range(arity)]


def bind(atom: Atom, df: DataFrame, weight: str | None = None) -> DataFrame:
    """The atom's facts with variables as column names; constants and repeated variables become filters."""
    names = [c for c in df.columns if c != weight]
    if len(names) != len(atom.terms):
        raise ProgramError(f"{atom.name} has {len(names)} columns and {len(atom.terms)} terms")
    cols, seen = [], {}
    for name, t in zip(names, atom.terms, strict=True):
        if isinstance(t, Const):
            df = df.where(F.col(name) == F.lit(t.value))
        elif t.name in seen:
            df = df.where(F.col(name) == F.col(seen[t.name]))
        else:
            seen[t.name] = name
            cols.append(F.col(name).alias(t.name))
    return df.select(*cols, *([F.col(weight)] if weight else []))


def body_join(rule: Rule, read: Callable[[int, Atom], DataFrame], weight: str | None = None, combine: Callable[[list[Column]], Column] | None = None) -> DataFrame:
    """All assignments of the rule's body; with ``weight`` the atoms' weights are combined into one."""
    todo = [(i, a) for i, a in enumerate(rule.body) if not a.negated]
    out, weights = None, []
    while todo:
        k = next((k for k, (_, a) in enumerate(todo) if out is None or set(a.variables) & set(out.columns)), None)
        if k is None:
            raise ProgramError(f"the body of {rule.head.name} falls into parts that share no variable")
        i, atom = todo.pop(k)
        part = bind(atom, read(i, atom), weight)
        if weight:
            part = part.withColumnRenamed(weight, f"{weight}_{i}")
            weights.append(F.col(f"{weight}_{i}"))
        out = part if out is None else out.join(part, [v for v in atom.variables if v in out.columns])
    for g in rule.guards:
        out = out.where(g)
    for i, atom in enumerate(rule.body):
        if atom.negated:
            out = out.join(bind(atom, read(i, atom)).distinct(), list(atom.variables), "left_anti")
    return out.withColumn(weight, combine(weights)).drop(*(f"{weight}_{i}" for i in range(len(rule.body)))) if weight else out


def project(rule: Rule, assignments: DataFrame, weight: str | None = None) -> DataFrame:
    terms = [(F.lit(t.value) if isinstance(t, Const) else F.expr(t.text) if isinstance(t, Expr) else F.col(t.name)).alias(f"a{i}") for i, t in enumerate(rule.head.terms)]
    return assignments.select(*terms, *([weight] if weight else []))


def union(dfs: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), dfs)


def evaluate(program: Program, tables: dict[str, DataFrame], mode: str = "seminaive", max_rounds: int | None = None, query: Atom | None = None) -> Result:
    """All derived predicates. ``mode`` is seminaive, naive, or bag (facts with their number of proofs in column m).

    ``query`` restricts the answer to its constants; where every recursive rule hands the bound argument on unchanged, the
    restriction is applied to the basis rules, so that only facts about the constants are ever derived.
    """
    info = analyze(program)
    missing = {a.name for r in program.rules for a in r.body} - program.derived - set(tables)
    if missing:
        raise ProgramError(f"no table for {', '.join(sorted(missing))}")
    if mode not in ("seminaive", "naive", "bag"):
        raise ProgramError(f"unknown mode {mode}")
    have = dict(tables)
    if mode == "bag":
        have = {n: df if "m" in df.columns else df.withColumn("m", F.lit(1).cast(COUNT)) for n, df in tables.items()}
    out = Result({})
    pushed = _pushed(program, query, info.recursive) if query else {}
    for stratum in info.strata:
        facts = _stratum(program, stratum, have, mode, max_rounds, out.logs, pushed)
        have |= facts
        out.facts |= facts
    if query:
        out.facts[query.name] = _restricted(out.facts[query.name], {i: t.value for i, t in enumerate(query.terms) if isinstance(t, Const)})
    return out


def _restricted(df: DataFrame, constants: dict[int, object]) -> DataFrame:
    for i, value in constants.items():
        df = df.where(F.col(f"a{i}") == F.lit(value))
    return df


def _pushed(program: Program, query: Atom, recursive: frozenset[str]) -> dict[str, dict[int, object]]:
    """Arguments of the query predicate whose constant may be applied to its basis rules."""
    if query.name not in recursive:
        return {}
    bound = {i: t.value for i, t in enumerate(query.terms) if isinstance(t, Const)}
    for r in program.of(query.name):
        for a in r.body:
            if a.name in recursive:
                bound = {i: v for i, v in bound.items() if a.name == query.name and r.head.terms[i] == a.terms[i]}
        if sum(a.name in recursive for a in r.body) > 1:
            return {}
    return {query.name: bound} if bound else {}


def _stratum(program: Program, names: tuple[str, ...], have: dict[str, DataFrame], mode: str, max_rounds: int | None, logs: dict[str, RoundLog], pushed: dict) -> dict[str, DataFrame]:
    rules = [r for n in names for r in program.of(n)]
    own = set(names)
    aggs = {r.agg for r in rules if r.agg}
    if aggs:
        return _improving(program, names, have, max_rounds, logs)
    weight = "m" if mode == "bag" else None
    product = lambda ws: reduce(lambda a, b: a * b, ws).cast(COUNT)
    basis = {n: [project(r, body_join(r, lambda i, a: have[a.name], weight, product), weight) for r in program.of(n) if not any(a.name in own for a in r.body)] for n in names}
    keys = {n: columns(program.arity[n]) for n in names}
    for n in names:
        logs[n] = RoundLog()
    recursive = [r for r in rules if any(a.name in own for a in r.body)]
    if mode == "bag":
        return _bag(program, names, basis, recursive, have, keys, max_rounds, logs)
    state, newest = {n: Levels() for n in names}, {}
    for n in names:
        if basis[n]:
            seed = _restricted(union(basis[n]), pushed.get(n, {}))
            newest[n], size = advance(seed, None, keys[n], logs[n], 0)
            state[n].add(newest[n], size)
    number = 0
    while recursive and (max_rounds is None or number < max_rounds):
        number += 1
        if number > GUARD:
            raise RuntimeError("no fixpoint")
        made: dict[str, list[DataFrame]] = {n: [] for n in names}
        for r in recursive:
            if mode == "naive":
                if all(a.name not in own or state[a.name].parts for a in r.body):
                    made[r.head.name].append(project(r, body_join(r, lambda i, a: state[a.name].all() if a.name in own else have[a.name])))
                continue
            for rule, ages in delta_rules(r, own):
                got = _aged(rule, ages, own, state, newest, have)
                if got is not None:
                    made[r.head.name].append(got)
        fresh: dict[str, DataFrame] = {}
        for n in names:
            if made[n]:
                level, size = advance(union(made[n]), state[n].all() if state[n].parts else None, keys[n], logs[n], number)
                if size:
                    fresh[n] = level
                    made[n] = [level]
        for n, level in fresh.items():
            state[n].add(level, logs[n].rows[-1]["fresh"])
        newest = fresh
        if not fresh:
            break
    return {n: state[n].all() if state[n].parts else _nothing(program, n, have) for n in names}


def _nothing(program: Program, name: str, have: dict[str, DataFrame]) -> DataFrame:
    some = next(iter(have.values()))
    return some.sparkSession.createDataFrame([], ", ".join(f"{c} long" for c in columns(program.arity[name])))


def _aged(rule: Rule, ages: tuple[str, ...], own: set[str], state: dict[str, Levels], newest: dict[str, DataFrame], have: dict[str, DataFrame]) -> DataFrame | None:
    """A delta rule's candidates, or None where an atom has no facts of the wanted age."""
    read: dict[int, DataFrame] = {}
    for i, (a, age) in enumerate(zip(rule.body, ages, strict=True)):
        if a.name not in own or a.negated:
            read[i] = have[a.name]
        elif age == "new":
            if a.name not in newest:
                return None
            read[i] = newest[a.name]
        else:
            parts = state[a.name]
            df = (parts.all() if parts.parts else None) if age == "all" or a.name not in newest else parts.before_last()
            if df is None:
                return None
            read[i] = df
    return project(rule, body_join(rule, lambda i, a: read[i]))


def _bag(program, names, basis, recursive, have, keys, max_rounds, logs) -> dict[str, DataFrame]:
    """Proofs are counted, not facts: nothing is dropped, so a cycle needs ``max_rounds``."""
    grouped = lambda dfs, n: cut(union(dfs).groupBy(*keys[n]).agg(F.sum("m").cast(COUNT).alias("m")))
    newest = {n: grouped(basis[n], n) for n in names if basis[n]}
    every = {n: [df] for n, df in newest.items()}
    own, number = set(names), 0
    product = lambda ws: reduce(lambda a, b: a * b, ws).cast(COUNT)
    while recursive and newest and (max_rounds is None or number < max_rounds):
        number += 1
        if number > 1_000:
            raise RuntimeError("the number of proofs does not end: the facts are cyclic; give max_rounds")
        start, made = time.time(), {n: [] for n in names}
        before = {n: [d for d in every[n] if d is not newest.get(n)] for n in every}
        for r in recursive:
            for rule, ages in delta_rules(r, own):
                pick = lambda i, a, ages=ages: have[a.name] if a.name not in own else newest[a.name] if ages[i] == "new" else union(before[a.name] if ages[i] == "old" else every[a.name])
                ok = all(a.name not in own or (a.name in newest if g == "new" else bool(before.get(a.name)) if g == "old" else bool(every.get(a.name))) for a, g in zip(rule.body, ages, strict=True))
                if ok:
                    made[r.head.name].append(project(rule, body_join(rule, pick, "m", product), "m"))
        newest = {}
        for n in names:
            if made[n]:
                df = grouped(made[n], n)
                rows, total = df.agg(F.count("*"), F.coalesce(F.sum("m"), F.lit(0))).first()
                logs[n].add(round=number, candidates=int(total), distinct=rows, fresh=rows, seconds=time.time() - start)
                if rows:
                    newest[n] = df
                    every.setdefault(n, []).append(df)
    return {n: union(every[n]).groupBy(*keys[n]).agg(F.sum("m").cast(COUNT).alias("m")) for n in names if n in every}


def _improving(program: Program, names: tuple[str, ...], have: dict[str, DataFrame], max_rounds: int | None, logs: dict[str, RoundLog]) -> dict[str, DataFrame]:
    """Least or greatest last argument of each key; a round goes on from the keys that improved."""
    if len(names) != 1:
        raise ProgramError("aggregates in mutual recursion are not supported")
    name, rules = names[0], program.of(names[0])
    if len({r.agg for r in rules}) != 1:
        raise ProgramError(f"every rule of {name} needs the same aggregate")
    pick = {"min": F.min, "max": F.max, "or": F.max}[rules[0].agg]
    *keys, value = columns(program.arity[name])
    best = lambda df: df.groupBy(*keys).agg(pick(value).alias(value))
    basis = [project(r, body_join(r, lambda i, a: have[a.name])) for r in rules if not any(a.name == name for a in r.body)]
    recursive = [r for r in rules if any(a.name == name for a in r.body)]
    newest = cut(best(union(basis)))
    # What improved is stored once, as a level; the value of a key is the best of the levels that hold it.
    levels, n = Levels(), newest.count()
    levels.add(newest, n)
    logs[name] = RoundLog()
    number = 0
    while recursive and n and (max_rounds is None or number < max_rounds):
        number, start = number + 1, time.time()
        if number > GUARD:
            raise RuntimeError("no fixpoint: the aggregate keeps improving")
        known = best(levels.all())
        made = []
        for r in recursive:
            for rule, ages in delta_rules(r, {name}):
                made.append(project(rule, body_join(rule, lambda i, a, ages=ages: have[a.name] if a.name != name else newest if ages[i] == "new" else known)))
        old = known.withColumnRenamed(value, "old")
        better = F.col(value) < F.col("old") if rules[0].agg == "min" else F.col(value) > F.col("old")
        newest = cut(best(union(made)).join(old, keys, "left").where(F.col("old").isNull() | better).select(*keys, value))
        n = newest.count()
        levels.add(newest, n)
        logs[name].add(round=number, candidates=n, distinct=n, fresh=n, seconds=time.time() - start)
    return {name: best(levels.all())}


def count_derivations(program: Program, tables: dict[str, DataFrame]) -> dict[int, int]:
    """By rule number, the satisfying assignments of its body over the complete relations."""
    have = tables | evaluate(program, tables).facts
    return {i: body_join(r, lambda _, a: have[a.name]).count() for i, r in enumerate(program.rules)}


def proof_fringe(program: Program, tables: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """Facts with the least number of leaves of a proof tree and the least height."""
    out = {}
    leaves = _annotated(program, tables, "leaves", 1, lambda ws: reduce(lambda a, b: a + b, ws))
    height = _annotated(program, tables, "height", 0, lambda ws: (F.greatest(*ws) if len(ws) > 1 else ws[0]) + 1)
    for n, df in leaves.items():
        out[n] = df.join(height[n], columns(program.arity[n]))
    return out


def _annotated(program: Program, tables: dict[str, DataFrame], name: str, leaf: int, combine: Callable[[list[Column]], Column]) -> dict[str, DataFrame]:
    """Least annotation of every derived fact: a min fixpoint over all derived predicates at once."""
    have = {n: df.withColumn(name, F.lit(leaf).cast("long")) for n, df in tables.items()}
    keys = {n: columns(program.arity[n]) for n in program.derived}
    known: dict[str, DataFrame] = {}
    while True:
        changed = 0
        current = dict(known)
        for n in sorted(program.derived):
            made = [project(r, body_join(r, lambda i, a: (have | current)[a.name], name, combine), name) for r in program.of(n) if all(a.name in have or a.name in current for a in r.body)]
            if not made:
                continue
            best = cut(union([*made, *([current[n]] if n in current else [])]).groupBy(*keys[n]).agg(F.min(name).cast("long").alias(name)))
            measure = lambda df, n=n: tuple(df.agg(F.count("*"), F.coalesce(F.sum(name), F.lit(0))).first())
            changed += n not in known or measure(best) != measure(known[n])
            known[n] = best
        if not changed:
            return known


def evaluate_contract(program: Program, tables: dict[str, DataFrame], name: str, cap: int = 5_000_000) -> tuple[DataFrame, int]:
    """Facts of one recursive binary predicate in few stages, for programs with a polynomial fringe; and the stages used.

    A stage applies all rules once, draws an edge from a head to its only unproved subgoal for every instance whose other
    subgoals are proved, closes those edges by doubling, and proves every head that reaches a proved fact. Unproved subgoals
    range over the values that some chain of base facts joins to a bound one, since no rule body falls apart; more than
    ``cap`` edges are refused.
    """
    if program.derived != {name} or program.arity[name] != 2:
        raise ProgramError("contraction takes one derived predicate with two arguments")
    basis = [project(r, body_join(r, lambda i, a: tables[a.name])) for r in program.rules if all(a.name != name for a in r.body)]
    recursive = [r for r in program.rules if any(a.name == name for a in r.body)]
    proved, stages = cut(union(basis).distinct()), 0
    domain = cut(proved.select(F.explode(F.array("a0", "a1")).alias("v")).distinct())
    spell = lambda c: F.xxhash64(F.col(c).cast("string"))
    met = [df.select(spell(df.columns[0]).alias("src"), spell(c).alias("dst")) for df in tables.values() for c in df.columns]
    kin = cut(components(union(met)))
    domain = cut(domain.withColumn("node", spell("v")).join(kin, "node").select("v", "component"))
    code = lambda a, b: F.xxhash64(a, b)
    while True:
        stages += 1
        heads = [project(r, body_join(r, lambda i, a: proved if a.name == name else tables[a.name])) for r in recursive]
        grown = cut(union([proved, *heads]).distinct())
        edges = []
        for r in recursive:
            for j, open_ in enumerate(r.body):
                if open_.name != name:
                    continue
                others = Rule(r.head, tuple(a for i, a in enumerate(r.body) if i != j), r.guards)
                rows = body_join(others, lambda i, a: grown if a.name == name else tables[a.name])
                for v in {*open_.variables, *r.head.variables} - set(rows.columns):
                    bound = next(c for c in rows.columns if c in {*open_.variables, *r.head.variables})
                    rows = rows.withColumn("node", spell(bound)).join(kin, "node").join(domain.select(F.col("v").alias(v), "component"), "component").drop("node", "component")
                term = lambda t: F.lit(t.value) if isinstance(t, Const) else F.col(t.name)
                h, g = [term(t) for t in r.head.terms], [term(t) for t in open_.terms]
                edges.append(rows.select(h[0].alias("h0"), h[1].alias("h1"), code(*h).alias("src"), code(*g).alias("dst")))
        drawn = cut(union(edges).distinct())
        if drawn.count() > cap:
            raise ProgramError(f"more than {cap} implication edges")
        known = grown.select(code(F.col("a0"), F.col("a1")).alias("dst")).distinct()
        # Parts of the implication graph without a proved fact cannot prove anything.
        part = cut(components(drawn.select("src", "dst")))
        alive = part.join(part.join(known.withColumnRenamed("dst", "node"), "node", "left_semi").select("component").distinct(), "component", "left_semi").select(F.col("node").alias("src"))
        drawn = cut(drawn.join(alive, "src", "left_semi"))
        closed = doubling_closure(drawn.select("src", "dst")).facts
        good = closed.join(known, "dst", "left_semi").select("src").distinct()
        new = cut(grown.union(drawn.join(good, "src", "left_semi").select(F.col("h0").alias("a0"), F.col("h1").alias("a1"))).distinct())
        if new.count() == proved.count():
            return new, stages
        proved = new


def substitute(text: str, names: dict[str, str]) -> str:
    return re.sub(r"\b\w+\b", lambda m: names.get(m.group(), m.group()), text)


TRANSITIVE = {
    "left": "P(X, Y) if E(X, Y). P(X, Y) if E(X, Z), P(Z, Y).",
    "right": "P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), E(Z, Y).",
    "nonlinear": "P(X, Y) if E(X, Y). P(X, Y) if P(X, Z), P(Z, Y).",
}
V = Var
