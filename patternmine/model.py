"""Logical form of a pattern query: terms, atoms, branches, queries.

A *pattern query* is a family of conjunctive queries that differ only in the
values of named parameters.  Its answer is the set of parameter assignments
whose own result satisfies a condition.  Everything here is an immutable value
object: building, checking and rewriting a query never touches Spark.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field, replace
from typing import Any


class PatternError(ValueError):
    """A query that is malformed, unsafe or badly typed; raised before any job."""


class _Ordered:
    """Comparison operators build ``Compare`` atoms."""

    def __lt__(self, other):
        return Compare(self, "<", as_term(other))

    def __le__(self, other):
        return Compare(self, "<=", as_term(other))

    def __gt__(self, other):
        return Compare(self, ">", as_term(other))

    def __ge__(self, other):
        return Compare(self, ">=", as_term(other))

    def ne(self, other):
        return Compare(self, "!=", as_term(other))

    def eq(self, other):
        return Compare(self, "=", as_term(other))


@dataclass(frozen=True)
class Var(_Ordered):
    name: str

    @property
    def column(self) -> str:
        return f"v_{self.name}"


@dataclass(frozen=True)
class Param(_Ordered):
    name: str

    @property
    def column(self) -> str:
        return f"p_{self.name}"


@dataclass(frozen=True)
class Lit:
    value: Any


Term = Var | Param | Lit


def as_term(x: Any) -> Term:
    return x if isinstance(x, (Var, Param, Lit)) else Lit(x)


def _symbols(terms: Iterable[Term]) -> frozenset:
    return frozenset(t for t in terms if not isinstance(t, Lit))


@dataclass(frozen=True)
class Match:
    """A positive atom: some row of ``predicate`` agrees with ``terms``."""

    predicate: str
    terms: tuple[Term, ...]

    @property
    def symbols(self) -> frozenset:
        return _symbols(self.terms)


@dataclass(frozen=True)
class Absent:
    """A negated atom: no row of ``predicate`` agrees with ``terms``."""

    predicate: str
    terms: tuple[Term, ...]

    @property
    def symbols(self) -> frozenset:
        return _symbols(self.terms)


OPS = ("<", "<=", ">", ">=", "=", "!=")


@dataclass(frozen=True)
class Compare:
    left: Term
    op: str
    right: Term

    def __post_init__(self):
        if self.op not in OPS:
            raise PatternError(f"unknown comparison {self.op!r}")

    @property
    def symbols(self) -> frozenset:
        return _symbols((self.left, self.right))


Atom = Match | Absent | Compare


@dataclass(frozen=True)
class Branch:
    """One conjunctive body with its head; ``tag`` keeps id domains apart in unions."""

    head: tuple[Var, ...]
    atoms: tuple[Atom, ...]
    tag: str = ""

    @property
    def params(self) -> frozenset[Param]:
        return frozenset(s for a in self.atoms for s in a.symbols if isinstance(s, Param))

    @property
    def positive(self) -> tuple[Match, ...]:
        return tuple(a for a in self.atoms if isinstance(a, Match))

    @property
    def symbols(self) -> frozenset:
        return frozenset(s for a in self.atoms for s in a.symbols) | frozenset(self.head)

    def keep(self, atoms: Iterable[Atom]) -> Branch:
        chosen = set(atoms)
        return replace(self, atoms=tuple(a for a in self.atoms if a in chosen))

    def plus(self, atoms: Iterable[Atom]) -> Branch:
        extra = tuple(a for a in atoms if a not in self.atoms)
        return replace(self, atoms=extra + self.atoms)


@dataclass(frozen=True)
class Answer:
    """A further named answer relation, used by ratio conditions."""

    name: str
    params: tuple[Param, ...]
    branches: tuple[Branch, ...]


@dataclass(frozen=True)
class PatternQuery:
    params: tuple[Param, ...]
    branches: tuple[Branch, ...]
    condition: Any
    answers: tuple[Answer, ...] = field(default=())

    def __post_init__(self):
        if not self.branches:
            raise PatternError("a query needs at least one branch")
        if len({len(b.head) for b in self.branches}) != 1:
            raise PatternError("all branches must have heads of one length")

    @property
    def body(self) -> Branch:
        if len(self.branches) != 1:
            raise PatternError("this method is for queries of one branch")
        return self.branches[0]


def var(names: str):
    made = tuple(Var(n) for n in names.split())
    return made[0] if len(made) == 1 else made


def param(names: str):
    made = tuple(Param(n) for n in names.split())
    return made[0] if len(made) == 1 else made


def match(predicate: str, *terms) -> Match:
    return Match(predicate, tuple(map(as_term, terms)))


def absent(predicate: str, *terms) -> Absent:
    return Absent(predicate, tuple(map(as_term, terms)))


def branch(find, where: Iterable[Atom], tag: str = "") -> Branch:
    head = tuple(find) if isinstance(find, (tuple, list)) else (find,)
    return Branch(head, tuple(dict.fromkeys(where)), tag)


def _sorted_params(branches: Iterable[Branch]) -> tuple[Param, ...]:
    return tuple(sorted({p for b in branches for p in b.params}, key=lambda p: p.name))


def pattern(find, where: Iterable[Atom], having, params: Iterable[Param] | None = None, answers: Iterable[Answer] = ()) -> PatternQuery:
    """One-branch query.  ``having`` is a condition from :mod:`patternmine.conditions`."""
    one = branch(find, where)
    return PatternQuery(tuple(params) if params else _sorted_params([one]), (one,), having, tuple(answers))


def union_of(branches: Iterable[Branch], having) -> PatternQuery:
    """Several bodies for one answer; head tuples count once per ``(tag, head)``."""
    branches = tuple(branches)
    return PatternQuery(_sorted_params(branches), branches, having)


def answer(name: str, find, where: Iterable[Atom]) -> Answer:
    one = branch(find, where)
    return Answer(name, _sorted_params([one]), (one,))


def substitute(b: Branch, mapping: dict) -> Branch:
    def term(t):
        return mapping.get(t, t)

    def atom(a):
        if isinstance(a, Compare):
            return Compare(term(a.left), a.op, term(a.right))
        return type(a)(a.predicate, tuple(map(term, a.terms)))

    return Branch(tuple(term(h) for h in b.head), tuple(map(atom, b.atoms)), b.tag)


def bind(query: PatternQuery, p: Param, value: Any) -> PatternQuery:
    """Replace a parameter by a constant; the constant becomes a pushed-down filter."""
    if p not in query.params:
        raise PatternError(f"no parameter {p.name}")
    to = {p: Lit(value)}
    return replace(
        query,
        params=tuple(q for q in query.params if q != p),
        branches=tuple(substitute(b, to) for b in query.branches),
        answers=tuple(replace(a, params=tuple(q for q in a.params if q != p), branches=tuple(substitute(b, to) for b in a.branches)) for a in query.answers),
    )
