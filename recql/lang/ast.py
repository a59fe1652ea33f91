"""Syntax tree of rule programs."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Const:
    value: int | float | str | bool


@dataclass(frozen=True)
class Wild:
    pass


@dataclass(frozen=True)
class Arith:
    op: str
    left: Term
    right: Term


@dataclass(frozen=True)
class Agg:
    """Aggregate of a head argument: min, max, sum or count."""

    fn: str
    term: Term


Term = Var | Const | Wild | Arith


@dataclass(frozen=True)
class Atom:
    pred: str
    args: tuple[Term | Agg, ...]


@dataclass(frozen=True)
class Not:
    atom: Atom


@dataclass(frozen=True)
class Compare:
    op: str
    left: Term
    right: Term


Literal = Atom | Not | Compare


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple[Literal, ...]

    def positive(self) -> list[Atom]:
        return [x for x in self.body if isinstance(x, Atom)]

    def aggregate(self) -> tuple[int, Agg] | None:
        found = [(i, a) for i, a in enumerate(self.head.args) if isinstance(a, Agg)]
        return found[0] if found else None


@dataclass
class Program:
    rules: list[Rule] = field(default_factory=list)
    facts: dict[str, list[tuple]] = field(default_factory=dict)
    outputs: list[str] = field(default_factory=list)

    def rule(self, head: Atom, *body: Literal) -> Program:
        """Builder form of a rule; returns the program for chaining."""
        self.rules.append(Rule(head, tuple(body)))
        return self

    def fact(self, pred: str, *rows: tuple) -> Program:
        self.facts.setdefault(pred, []).extend(rows)
        return self


class Pred:
    """`Pred("link")("x", "y")` is an atom: strings are variables, "_" a wildcard, other values constants."""

    def __init__(self, name: str):
        self.name = name

    def __call__(self, *args: object) -> Atom:
        return Atom(self.name, tuple(as_term(a) for a in args))


def as_term(a: object) -> Term | Agg:
    if isinstance(a, Var | Const | Wild | Arith | Agg):
        return a
    if isinstance(a, str):
        return Wild() if a == "_" else Var(a)
    return Const(a)  # type: ignore[arg-type]


def variables(t: Term | Agg) -> Iterator[str]:
    if isinstance(t, Var):
        yield t.name
    elif isinstance(t, Arith):
        yield from variables(t.left)
        yield from variables(t.right)
    elif isinstance(t, Agg):
        yield from variables(t.term)
