"""Programs, rules and atoms, and the text they are read from.

Notation: ``P(X, Y) if E(X, Z), P(Z, Y), not B(Z), {X < Y}.`` Upper-case names are variables, lower-case names, numbers and
quoted strings are constants, braces hold a SQL condition over the variables. ``D(X, Y, min W)`` keeps the least W of each
(X, Y); ``max`` the greatest, and ``or`` one where any is one, else zero.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Const:
    value: object


@dataclass(frozen=True)
class Expr:
    """A SQL expression over the rule's variables, as a head term."""

    text: str


@dataclass(frozen=True)
class Atom:
    name: str
    terms: tuple
    negated: bool = False

    @property
    def variables(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(t.name for t in self.terms if isinstance(t, Var)))


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple[Atom, ...]
    guards: tuple[str, ...] = ()
    agg: str | None = None  # min, max or or, over the last head term


@dataclass(frozen=True)
class Program:
    rules: tuple[Rule, ...]
    arity: dict[str, int] = field(default_factory=dict, compare=False)

    @property
    def derived(self) -> set[str]:
        return {r.head.name for r in self.rules}

    def of(self, name: str) -> tuple[Rule, ...]:
        return tuple(r for r in self.rules if r.head.name == name)


class ProgramError(ValueError):
    """A program that is refused, with the reason."""


TOKEN = re.compile(r"\s*(?:(?P<brace>\{[^}]*\})|(?P<number>-?\d+(?:\.\d+)?)|(?P<string>'[^']*')|(?P<name>[A-Za-z_]\w*)|(?P<mark>[(),.+*-]))")


class _Reader:
    def __init__(self, text: str):
        self.tokens, at = [], 0
        text = re.sub(r"%[^\n]*", "", text).rstrip()
        while at < len(text):
            m = TOKEN.match(text, at)
            if not m:
                raise ProgramError(f"cannot read {text[at : at + 20]!r}")
            self.tokens.append((m.lastgroup, m.group(m.lastgroup)))
            at = m.end()
        self.at = 0

    def peek(self, value: str | None = None) -> bool:
        return self.at < len(self.tokens) and (value is None or self.tokens[self.at][1] == value)

    def take(self, value: str | None = None) -> tuple[str, str]:
        if not self.peek(value):
            raise ProgramError(f"expected {value or 'more'} after {' '.join(t for _, t in self.tokens[max(0, self.at - 4) : self.at])!r}")
        self.at += 1
        return self.tokens[self.at - 1]

    def term(self):
        kind, text = self.take()
        first = Const(float(text) if "." in text else int(text)) if kind == "number" else Const(text[1:-1]) if kind == "string" else Var(text) if text[0].isupper() else Const(text)
        words = [text]
        while self.peek("+") or self.peek("-") or self.peek("*"):
            words += [self.take()[1], self.take()[1]]
        return Expr(" ".join(words)) if len(words) > 1 else first

    def atom(self, negated: bool = False) -> tuple[Atom, str | None]:
        name, agg, terms = self.take()[1], None, []
        self.take("(")
        while not self.peek(")"):
            if self.peek("min") or self.peek("max") or self.peek("or"):
                agg = self.take()[1]
            terms.append(self.term())
            if not self.peek(")"):
                self.take(",")
        self.take(")")
        return Atom(name, tuple(terms), negated), agg

    def rule(self) -> Rule:
        head, agg = self.atom()
        body, guards = [], []
        if self.peek("if"):
            self.take("if")
            while True:
                if self.tokens[self.at][0] == "brace":
                    guards.append(self.take()[1][1:-1].strip())
                elif self.peek("not"):
                    self.take("not")
                    body.append(self.atom(True)[0])
                else:
                    body.append(self.atom()[0])
                if not self.peek(","):
                    break
                self.take(",")
        self.take(".")
        return Rule(head, tuple(body), tuple(guards), agg)


def parse(text: str) -> Program:
    """Read and check a program."""
    reader, rules = _Reader(text), []
    while reader.peek():
        rules.append(reader.rule())
    return checked(tuple(rules))


def checked(rules: tuple[Rule, ...]) -> Program:
    """Refuse unsafe rules and predicates with two arities."""
    arity: dict[str, int] = {}
    for r in rules:
        for a in (r.head, *r.body):
            if arity.setdefault(a.name, len(a.terms)) != len(a.terms):
                raise ProgramError(f"{a.name} occurs with {arity[a.name]} and {len(a.terms)} terms")
        bound = {v for a in r.body if not a.negated for v in a.variables}
        used = {t.name for t in r.head.terms if isinstance(t, Var)} | {v for a in r.body if a.negated for v in a.variables}
        used |= {w for t in r.head.terms if isinstance(t, Expr) for w in re.findall(r"\b[A-Z]\w*", t.text)}
        if used - bound:
            raise ProgramError(f"unsafe rule for {r.head.name}: {', '.join(sorted(used - bound))} not bound by a positive atom")
        if not any(not a.negated for a in r.body):
            raise ProgramError(f"the rule for {r.head.name} has no positive atom")
    return Program(tuple(rules), arity)
