"""Dependencies, strata, recursion classes, the sufficient test for a polynomial fringe, and rewritings of programs."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from recurra.datalog.ir import Atom, Program, ProgramError, Rule, Var, checked


@dataclass(frozen=True)
class Analysis:
    strata: tuple[tuple[str, ...], ...]  # predicates that are evaluated together, in order
    recursive: frozenset[str]
    kind: dict[int, str]  # by rule number: nonrecursive, linear, nonlinear
    mutual: bool


def analyze(program: Program) -> Analysis:
    names = sorted(program.derived)
    needs = {n: {a.name for r in program.of(n) for a in r.body if a.name in program.derived} for n in names}
    reach = {n: set(needs[n]) for n in names}
    for k in names:
        for i in names:
            if k in reach[i]:
                reach[i] |= reach[k]
    part = {n: frozenset({n} | {m for m in reach[n] if n in reach[m]}) for n in names}
    for r in program.rules:
        for a in r.body:
            if a.negated and a.name in part.get(r.head.name, ()):
                raise ProgramError(f"not stratified: {r.head.name} depends on its own negation through {a.name}")
    order: list[tuple[str, ...]] = []
    left = set(names)
    while left:
        ready = {n for n in left if all(m in part[n] or m not in left for m in reach[n])}
        for n in sorted(ready):
            if n in left:
                order.append(tuple(sorted(part[n])))
                left -= part[n]
    recursive = frozenset(n for n in names if n in reach[n])
    count = [sum(a.name in part[r.head.name] and r.head.name in recursive for a in r.body) for r in program.rules]
    return Analysis(tuple(order), recursive, {i: ("nonrecursive", "linear")[c] if c < 2 else "nonlinear" for i, c in enumerate(count)}, any(len(s) > 1 for s in order))


def delta_rules(rule: Rule, recursive: set[str]) -> list[tuple[Rule, tuple[str, ...]]]:
    """One copy of the rule for each recursive atom: it reads the newest facts there, those before this round at earlier
    recursive atoms, and all at later ones. Every assignment fires in exactly one round and copy."""
    at = [i for i, a in enumerate(rule.body) if a.name in recursive and not a.negated]
    return [(rule, tuple("new" if i == j else "old" if i in at and i < j else "all" for i in range(len(rule.body)))) for j in at]


def is_chain_rule(rule: Rule) -> bool:
    """Whether the body is a path from the head's first variable to its last."""
    atoms = (rule.head, *rule.body)
    if any(len(a.terms) != 2 or a.negated or not all(isinstance(t, Var) for t in a.terms) for a in atoms) or rule.guards:
        return False
    path = [rule.body[0].terms[0].name]
    for a in rule.body:
        if a.terms[0].name != path[-1]:
            return False
        path.append(a.terms[1].name)
    return len(set(path)) == len(path) and (path[0], path[-1]) == tuple(t.name for t in rule.head.terms)


def words_between(rule: Rule) -> list[tuple[str, ...]]:
    """The base predicates of a chain rule before, between and after its recursive atoms."""
    out: list[tuple[str, ...]] = [()]
    for a in rule.body:
        if a.name == rule.head.name:
            out.append(())
        else:
            out[-1] = (*out[-1], a.name)
    return out


def chain_fringe(rule: Rule) -> tuple[str, str]:
    """The table for a single recursive chain rule. A proof reads a path's labels with a stack of what is still to be read.

    One kind of pending work makes the stack a counter, and a path that a counter can read has one of polynomial length.
    """
    before, *between, after = words_between(rule)
    if len(between) == 0:
        return "polynomial", "one recursive atom: a path with one leaf set a step"
    if not before and not after and not any(between):
        return "polynomial", "the predicate composed with itself: transitive closure and its powers"
    if len(set(between)) > 1:
        return "unknown", "different base words between the recursive atoms: more than one kind of pending work"
    if not before and not after:
        return "polynomial", "one base word between the recursive atoms: the closure of the basis followed by that word"
    if not after:
        return "polynomial", "nothing follows the last recursive atom: pending work is a number of equal pieces, read forwards"
    if not before:
        return "polynomial", "nothing precedes the first recursive atom: pending work is a number of equal pieces, read backwards"
    return "unknown", "base words on both sides: pending work of more than one kind"


def fringe_class(program: Program) -> tuple[str, str]:
    """("polynomial" or "unknown", reason): a sufficient test only."""
    info = analyze(program)
    kinds = set(info.kind.values())
    if "nonlinear" not in kinds:
        return "polynomial", "every recursive rule is linear: a proof tree is a path with one leaf set a step"
    wide = [r for i, r in enumerate(program.rules) if info.kind[i] == "nonlinear"]
    others = [r for i, r in enumerate(program.rules) if info.kind[i] == "linear"]
    if len(info.recursive) == 1 and len(wide) == 1 and not others and is_chain_rule(wide[0]):
        return chain_fringe(wide[0])
    return "unknown", "a nonlinear rule that is not the only recursive one, or not a chain"


def binarize(rule: Rule, order: list[int] | None = None) -> tuple[Rule, ...]:
    """The rule as a sequence of two-atom rules over auxiliary predicates that keep only the variables still needed."""
    body = [rule.body[i] for i in order] if order else list(rule.body)
    if len(body) <= 2:
        return (replace(rule, body=tuple(body)),)
    out, left = [], body[0]
    for k, atom in enumerate(body[1:-1], 1):
        later = {v for a in body[k + 1 :] for v in a.variables} | set(rule.head.variables) | {v for g in rule.guards for v in re.findall(r"[A-Za-z_]\w*", g)}
        kept = [v for v in dict.fromkeys((*left.variables, *atom.variables)) if v in later]
        aux = Atom(f"{rule.head.name}_{k}", tuple(Var(v) for v in kept))
        out.append(Rule(aux, (left, atom)))
        left = aux
    return (*out, replace(rule, body=(left, body[-1])))


def to_nonlinear(program: Program) -> Program:
    """An equivalent nonlinear program where one is known: closure rules, and a step relation applied to any basis."""
    info = analyze(program)
    if len(info.recursive) != 1 or info.mutual:
        raise ProgramError("no conversion: more than one recursive predicate")
    name = next(iter(info.recursive))
    rules = program.of(name)
    steps = [r for r in rules if any(a.name == name for a in r.body)]
    bases = [r for r in rules if r not in steps]
    if len(steps) != 1 or len(steps[0].body) != 2 or not is_chain_rule(steps[0]) or sum(a.name == name for a in steps[0].body) != 1:
        raise ProgramError("no conversion: the recursive rule is not one step relation composed with the predicate")
    step = steps[0]
    edge = next(a for a in step.body if a.name != name)
    if edge.name in program.derived:
        raise ProgramError("no conversion: the step relation is itself derived")
    x, y, z = Var("X"), Var("Y"), Var("Z")
    others = tuple(r for r in program.rules if r.head.name != name)
    if len(bases) == 1 and len(bases[0].body) == 1 and bases[0].body[0].name == edge.name and is_chain_rule(bases[0]):
        return checked((*others, bases[0], Rule(Atom(name, (x, y)), (Atom(name, (x, z)), Atom(name, (z, y))))))
    closed = f"{edge.name}_closed"
    tc = (Rule(Atom(closed, (x, y)), (Atom(edge.name, (x, y)),)), Rule(Atom(closed, (x, y)), (Atom(closed, (x, z)), Atom(closed, (z, y)))))
    start = f"{name}_start"
    basis = tuple(replace(r, head=replace(r.head, name=start)) for r in bases)
    pair = (Atom(closed, (x, z)), Atom(start, (z, y))) if step.body[0].name == edge.name else (Atom(start, (x, z)), Atom(closed, (z, y)))
    return checked((*others, *tc, *basis, Rule(Atom(name, (x, y)), (Atom(start, (x, y)),)), Rule(Atom(name, (x, y)), pair)))
