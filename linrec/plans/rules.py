"""Rule text to a query: one exit rule, one linear recursive rule, a goal with a bound first argument.

    kin(X, Y) :- same(X, Y).
    kin(X, Y) :- parent(X, X1), kin(X1, Y1), parent(Y, Y1).
    ?- kin("O0", Y).

Left and right may be conjunctions: atoms that share variables, directly or
through others, with the head's first argument make left, with its second right.
An exit rule ``kin(X, X).`` is the identity.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.plans.query import LinearQuery, UnsupportedQuery

_TOKEN = re.compile(r'\s*(:-|\?-|[(),.?]|"[^"]*"|\'[^\']*\'|-?\d+|[A-Za-z_]\w*)')


@dataclass(frozen=True)
class Term:
    value: object
    is_variable: bool


@dataclass(frozen=True)
class Atom:
    name: str
    terms: tuple[Term, ...]

    def variables(self) -> set[str]:
        return {t.value for t in self.terms if t.is_variable}


class _Reader:
    def __init__(self, text: str):
        text = re.sub(r"%[^\n]*", "", text)
        self.tokens, at = [], 0
        while text[at:].strip():
            m = _TOKEN.match(text, at)
            if not m:
                raise UnsupportedQuery(f"cannot read {text[at:at + 20]!r}")
            self.tokens.append(m[1])
            at = m.end()
        self.at = 0

    def peek(self) -> str | None:
        return self.tokens[self.at] if self.at < len(self.tokens) else None

    def take(self, wanted: str | None = None) -> str:
        found = self.peek()
        if found is None or (wanted and found != wanted):
            raise UnsupportedQuery(f"expected {wanted or 'more'}, found {found}")
        self.at += 1
        return found

    def term(self) -> Term:
        t = self.take()
        if t[0] in "\"'":
            return Term(t[1:-1], False)
        if re.fullmatch(r"-?\d+", t):
            return Term(int(t), False)
        return Term(t, t[0].isupper() or t[0] == "_")

    def atom(self) -> Atom:
        name = self.take()
        self.take("(")
        terms = [self.term()]
        while self.peek() == ",":
            self.take()
            terms.append(self.term())
        self.take(")")
        return Atom(name, tuple(terms))

    def clauses(self) -> tuple[list[tuple[Atom, list[Atom]]], Atom | None]:
        rules, goal = [], None
        while self.peek():
            if self.peek() == "?-":
                self.take()
                goal = self.atom()
                self.take(self.peek() if self.peek() in (".", "?") else ".")
                continue
            head, body = self.atom(), []
            if self.peek() == ":-":
                self.take()
                body.append(self.atom())
                while self.peek() == ",":
                    self.take()
                    body.append(self.atom())
            if self.peek() == "?" and not body:
                self.take()
                goal = head
                continue
            self.take(".")
            rules.append((head, body))
        return rules, goal


def _table(atom: Atom, tables: dict[str, DataFrame]) -> DataFrame:
    if atom.name not in tables:
        raise UnsupportedQuery(f"no table {atom.name}")
    df = tables[atom.name]
    if len(df.columns) != len(atom.terms):
        raise UnsupportedQuery(f"{atom.name} has {len(df.columns)} columns, not {len(atom.terms)}")
    out: dict[str, str] = {}
    for column, term in zip(df.columns, atom.terms):
        if not term.is_variable:
            df = df.where(F.col(column) == F.lit(term.value))
        elif term.value in out:
            df = df.where(F.col(column) == F.col(out[term.value]))
        else:
            out[term.value] = column
    return df.select(*(F.col(c).alias(v) for v, c in out.items()))


def _conjunction(atoms: list[Atom], tables: dict[str, DataFrame], ends: tuple[str, str], names: tuple[str, str]) -> DataFrame:
    """The join of atoms, in an order in which each shares a variable with those before, projected to two variables."""
    left = list(atoms)
    first = left.pop(0)
    df, known = _table(first, tables), first.variables()
    while left:
        nxt = next((a for a in left if a.variables() & known), None)
        if nxt is None:
            raise UnsupportedQuery("a body has atoms that share no variable")
        left.remove(nxt)
        df = df.join(_table(nxt, tables), sorted(nxt.variables() & known))
        known |= nxt.variables()
    if not set(ends) <= known:
        raise UnsupportedQuery(f"{ends} are not both in {[a.name for a in atoms]}")
    return df.select(F.col(ends[0]).alias(names[0]), F.col(ends[1]).alias(names[1]))


def _connected(body: list[Atom], start: set[str]) -> list[Atom]:
    known, out, changed = set(start), [], True
    while changed:
        changed = False
        for a in body:
            if a not in out and a.variables() & known:
                out.append(a)
                known |= a.variables()
                changed = True
    return out


def parse_rules(text: str, tables: dict[str, DataFrame]) -> LinearQuery:
    """The query of a rule text over named tables; ``UnsupportedQuery`` for anything but one exit and one linear rule with a bound goal."""
    rules, goal = _Reader(text).clauses()
    if goal is None or len(goal.terms) != 2 or goal.terms[0].is_variable or not goal.terms[1].is_variable:
        raise UnsupportedQuery("the goal needs a bound first and a free second argument")
    own = [(h, b) for h, b in rules if h.name == goal.name]
    if len(own) != len(rules):
        raise UnsupportedQuery("other derived predicates: give them as tables")
    uses = [sum(a.name == goal.name for a in b) for _, b in own]
    if sorted(uses) != [0, 1]:
        raise UnsupportedQuery("one exit rule and one linear recursive rule are needed")
    (head, body), (exit_head, exit_body) = own[uses.index(1)], own[uses.index(0)]
    for h in (head, exit_head):
        if len(h.terms) != 2 or not all(t.is_variable for t in h.terms):
            raise UnsupportedQuery("heads have two variables")
    x, y = (t.value for t in head.terms)
    step = next(a for a in body if a.name == goal.name)
    if len(step.terms) != 2 or not all(t.is_variable for t in step.terms):
        raise UnsupportedQuery("the recursive atom has two variables")
    x1, y1 = (t.value for t in step.terms)
    rest = [a for a in body if a is not step]
    lefts, rights = _connected(rest, {x, x1}), _connected(rest, {y, y1})
    if not lefts or not rights or any(a in rights for a in lefts) or len(lefts) + len(rights) != len(rest):
        raise UnsupportedQuery("left and right must be apart and cover the body")
    left = _conjunction(lefts, tables, (x, x1), ("x", "x1"))
    right = _conjunction(rights, tables, (y, y1), ("y", "y1"))
    ex, ey = (t.value for t in exit_head.terms)
    cross = None
    if exit_body or ex != ey:
        if not exit_body:
            raise UnsupportedQuery("an exit rule without a body is the identity")
        cross = _conjunction(exit_body, tables, (ex, ey), ("x", "y"))
    return LinearQuery(left, cross, right, goal.terms[0].value, goal.name).validate()
