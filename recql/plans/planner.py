"""Rules to DataFrame plans: join order, differentiated versions, placement, early projection."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..lang.ast import Agg, Arith, Atom, Compare, Const, Not, Rule, Term, Var, variables
from ..operators.joins import BudgetError


@dataclass(frozen=True)
class Version:
    """A rule with one body atom read from the delta (None: no recursive atom), and the order of its atoms."""

    rule: Rule
    delta_at: int | None
    order: tuple[int, ...]


def names(atom: Atom) -> list[str]:
    return list(dict.fromkeys(v for a in atom.args for v in variables(a)))


def join_order(rule: Rule, first: int | None) -> tuple[int, ...]:
    """Left-deep order from `first` on: next the atom that shares most variables, the
    earlier one on a tie."""
    atoms = rule.positive()
    todo = list(range(len(atoms)))
    order: list[int] = []
    bound: set[str] = set()
    while todo:
        nxt = first if first is not None and not order else max(todo, key=lambda i: (len(bound & set(names(atoms[i]))), -i))
        order.append(nxt)
        todo.remove(nxt)
        bound |= set(names(atoms[nxt]))
    return tuple(order)


def differentiate(rule: Rule, recursive: set[str]) -> list[Version]:
    """One version for each recursive atom: the delta there, all of what is known before
    it, and only what was known before the last round after it."""
    at = [i for i, a in enumerate(rule.positive()) if a.pred in recursive]
    return [Version(rule, i, join_order(rule, i)) for i in at]


def decompose(rule: Rule, first: int | None = None) -> list[tuple[Atom, list[str], list[str]]]:
    """The rule's joins as (atom, shared variables, variables kept afterwards): what
    neither the head nor a later literal needs is projected away at once."""
    atoms, order = rule.positive(), join_order(rule, first)
    out, bound = [], set()
    for step, i in enumerate(order):
        own = set(names(atoms[i]))
        later = {v for j in order[step + 1 :] for v in names(atoms[j])} | {v for a in rule.head.args for v in variables(a)}
        for x in rule.body:
            if isinstance(x, Compare):
                later |= set(variables(x.left)) | set(variables(x.right))
            elif isinstance(x, Not):
                later |= set(names(x.atom))
        shared = sorted(bound & own)
        bound |= own
        out.append((atoms[i], shared, sorted(bound & later)))
    return out


def placement(versions: list[Version], arity: dict[str, int], preds: list[str]) -> dict[str, list[int]]:
    """Columns by which each recursive predicate is placed: those its delta is probed by
    first. All of them if it is never joined."""
    out: dict[str, list[int]] = {}
    for v in versions:
        if v.delta_at is None or len(v.order) < 2:
            continue
        atom = v.rule.positive()[v.delta_at]
        nxt = set(names(v.rule.positive()[v.order[1]]))
        cols = [i for i, a in enumerate(atom.args) if isinstance(a, Var) and a.name in nxt]
        if cols and atom.pred in preds:
            out.setdefault(atom.pred, cols)
    return {p: out.get(p, list(range(arity[p]))) for p in preds}


def term(t: Term | Agg) -> Column:
    if isinstance(t, Var):
        return F.col(f"v_{t.name}")
    if isinstance(t, Const):
        return F.lit(t.value).cast("bigint") if isinstance(t.value, int) and not isinstance(t.value, bool) else F.lit(t.value)
    if isinstance(t, Arith):
        l, r = term(t.left), term(t.right)
        return l + r if t.op == "+" else l - r if t.op == "-" else l * r if t.op == "*" else l / r
    raise ValueError(f"{t} is no value")


def atom_frame(df: DataFrame, atom: Atom) -> DataFrame:
    """The atom's variables as columns v_<name>; constants and repeated variables become filters."""
    first: dict[str, int] = {}
    for i, a in enumerate(atom.args):
        if isinstance(a, Const):
            df = df.where(F.col(f"c{i}") == term(a))
        elif isinstance(a, Var):
            if a.name in first:
                df = df.where(F.col(f"c{i}") == F.col(f"c{first[a.name]}"))
            else:
                first[a.name] = i
    if not first:
        return df.select(F.lit(True).alias("v_")).limit(1)
    return df.select(*[F.col(f"c{i}").alias(f"v_{n}") for n, i in first.items()])


def explain_program(program) -> str:
    """Strata, rules, their differentiated versions, each join's key, and placements."""
    out = []
    for k, s in enumerate(program.strata):
        out.append(f"stratum {k}: {', '.join(s.preds)}{' (recursive)' if s.recursive else ''}")
        versions = [v for r in s.rules for v in (differentiate(r, set(s.preds)) or [Version(r, None, join_order(r, None))])]
        if s.recursive:
            out += [f"  {p} placed by column {', '.join(str(c + 1) for c in cols)}" for p, cols in placement(versions, program.arity, s.preds).items()]
        for v in versions:
            atoms = v.rule.positive()
            out.append(f"  {v.rule.head.pred} <- delta {atoms[v.delta_at].pred}" if v.delta_at is not None else f"  {v.rule.head.pred} <- seed")
            out += [f"    {a.pred} on {', '.join(shared) or '-'}, keep {', '.join(kept)}" for a, shared, kept in decompose(v.rule, v.order[0] if v.order else None)]
    return "\n".join(out)


_OPS: dict[str, Callable[[Column, Column], Column]] = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}


def evaluate(version: Version, frame: Callable[[int, Atom], DataFrame], join: Callable[[DataFrame, int, Atom, list[str]], DataFrame], negated: Callable[[Atom], DataFrame], types: list[str], distinct_early: bool = False) -> DataFrame:
    """The head's columns c0, c1, … . `frame` gives an atom's tuples, `join` adds an atom
    to what is joined so far, `negated` gives a negated atom's tuples."""
    rule = version.rule
    atoms = rule.positive()
    todo = [c for c in rule.body if isinstance(c, Compare)]
    steps = decompose(rule, version.order[0] if version.order else None)
    cur: DataFrame | None = None
    for step, i in enumerate(version.order):
        shared = [f"v_{v}" for v in steps[step][1]]
        if cur is None:
            cur = frame(i, atoms[i])
        elif shared:
            cur = join(cur, i, atoms[i], shared)
        else:
            cur = _pair_all(cur, frame(i, atoms[i]))
        cur = _restrict(cur, todo)
        keep = [c for c in cur.columns if c[2:] in steps[step][2] or c[2:] not in {v for a in atoms for v in names(a)}]
        if keep and set(keep) != set(cur.columns):
            cur = cur.select(keep)
            if distinct_early and step + 1 < len(version.order):
                cur = cur.distinct()
    if cur is None or todo:
        raise ValueError(f"the rule for {rule.head.pred} can't be ordered")
    for x in rule.body:
        if isinstance(x, Not):
            other = negated(x.atom)
            on = [c for c in other.columns if c in cur.columns]
            cur = cur.join(other.distinct(), on, "left_anti") if on else cur.join(other.limit(1), F.lit(True), "left_anti")
    return cur.select(*[term(a.term if isinstance(a, Agg) else a).cast(_spark_type(t)).alias(f"c{k}") for k, (a, t) in enumerate(zip(rule.head.args, types, strict=True))])


#: Rows that two unrelated atoms of a body may pair up.
PAIR_BUDGET = 10_000_000


def _pair_all(left: DataFrame, right: DataFrame) -> DataFrame:
    pairs = left.count() * right.count()
    if pairs > PAIR_BUDGET:
        raise BudgetError(f"two atoms share no variable: {pairs} pairs, {PAIR_BUDGET} allowed")
    return left.crossJoin(right)


def _spark_type(t: str) -> str:
    return "decimal(38,18)" if t == "decimal" else t


def _restrict(df: DataFrame, todo: list[Compare]) -> DataFrame:
    """Apply the comparisons whose variables are bound; those applied leave `todo`."""
    moved = True
    while moved:
        moved = False
        for c in list(todo):
            have = {x[2:] for x in df.columns}
            l, r = set(variables(c.left)), set(variables(c.right))
            if l | r <= have:
                df = df.where(_OPS[c.op](term(c.left), term(c.right)))
            elif c.op == "=" and isinstance(c.left, Var) and c.left.name not in have and r <= have:
                df = df.withColumn(f"v_{c.left.name}", term(c.right))
            elif c.op == "=" and isinstance(c.right, Var) and c.right.name not in have and l <= have:
                df = df.withColumn(f"v_{c.right.name}", term(c.left))
            else:
                continue
            todo.remove(c)
            moved = True
    return df
