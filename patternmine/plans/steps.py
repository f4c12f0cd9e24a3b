"""Screens and static screening plans.

A screen keeps the assignments of some parameters for which a safe sub-body
passes the query's condition.  A plan is a sequence of screens, each of which
may use the survivors of earlier ones; the last one keeps the whole body.
Plans stay lazy: survivors are joined in with left-semi joins, so Spark decides
at run time, from sizes, between broadcast and shuffled joins.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.catalog import Catalog
from patternmine.compile import answers_to_df, evaluate_body, finish
from patternmine.conditions import Condition, summed, weights_are_non_negative
from patternmine.model import Branch, Match, Param, PatternError, PatternQuery
from patternmine.plans.safety import require_safe, safety
from patternmine.sources.scratch import store


@dataclass(frozen=True)
class Screen:
    """One step: survivors of ``params`` under ``branches`` and ``condition``."""

    name: str
    params: tuple[Param, ...]
    branches: tuple[Branch, ...]
    condition: Condition

    @property
    def atom(self) -> Match:
        """The left side, as later steps use it."""
        return Match(self.name, self.params)

    def using(self, earlier: list[Screen]) -> Screen:
        """The same step with the survivors of earlier steps added to each body."""
        extra = [s.atom for s in earlier]
        return replace(self, branches=tuple(b.plus([a for a in extra if set(a.terms) <= b.params]) for b in self.branches))


@dataclass(frozen=True)
class ScreenPlan:
    query: PatternQuery
    screens: tuple[Screen, ...]

    @property
    def final(self) -> Screen:
        return self.screens[-1]

    def __len__(self):
        return len(self.screens)


@dataclass(frozen=True)
class ScreenTrace:
    """What one screen removed."""

    screen: str
    values_in: int
    values_out: int
    rows_in: int
    rows_out: int
    seconds: float


def _by_name(params) -> tuple[Param, ...]:
    return tuple(sorted(params, key=lambda p: p.name))


def make_screen(q: PatternQuery, atoms, name: str | None = None) -> Screen:
    """A screen from the chosen atoms of a one-branch query."""
    sub = q.body.keep(atoms)
    if len(sub.atoms) != len(set(atoms)):
        raise PatternError("a screen may use only atoms of the query")
    return make_union_screen(q, (sub,), name)


def make_union_screen(q: PatternQuery, subs: tuple[Branch, ...], name: str | None = None) -> Screen:
    """A screen for a union: one safe sub-body for every branch, over one parameter set."""
    if len(subs) != len(q.branches):
        raise PatternError("every branch of a union needs a sub-body")
    for sub in subs:
        require_safe(sub)
    if len({s.params for s in subs}) != 1:
        raise PatternError("the sub-bodies of a union must mention the same parameters")
    condition = q.condition.monotone_part()
    if condition is None:
        raise PatternError("the condition has no monotone part to screen with")
    params = _by_name(subs[0].params)
    return Screen(name or "ok_" + "_".join(p.name for p in params), params, tuple(subs), condition)


def single_step(q: PatternQuery) -> ScreenPlan:
    """No screens: the body and its condition once."""
    return ScreenPlan(q, (Screen("result", q.params, q.branches, q.condition),))


def plan_from(q: PatternQuery, screens: list[Screen], chain: bool = False) -> ScreenPlan:
    """A plan from hand-made screens; ``chain`` lets each use the ones before it."""
    done: list[Screen] = []
    for s in screens:
        done.append(s.using(done) if chain else s)
    return ScreenPlan(q, (*done, Screen("result", q.params, q.branches, q.condition).using(done)))


def materialize(df: DataFrame, mode: str | None, path: str | None = None) -> DataFrame:
    """Keep a step's result: not at all, cached, stored in the folder of spark.checkpoint.dir, or as Parquet at ``path``."""
    if mode in (None, "lazy"):
        return df
    if mode == "cache":
        return df.persist()
    if mode == "checkpoint":
        return store(df)
    if mode == "parquet":
        df.write.mode("overwrite").parquet(path)
        return df.sparkSession.read.parquet(path)
    raise PatternError(f"unknown mode {mode}")


def run_screen(screen: Screen, catalog: Catalog, survivors: dict[str, DataFrame] | None = None, **how) -> DataFrame:
    """The surviving parameter values of one step."""
    df, unique = answers_to_df(screen.params, screen.branches, catalog, survivors, **how)
    return finish(df, unique, screen.params, screen.condition).select(*[p.column for p in screen.params])


def can_screen(q: PatternQuery, catalog: Catalog) -> bool:
    """Monotone part present and, for sums, no negative weight."""
    part = q.condition.monotone_part()
    if part is None:
        return False
    for v in summed(part):
        for b in q.branches:
            a = next(a for a in b.positive if v in a.terms)
            relation = catalog[a.predicate]
            if not weights_are_non_negative(relation.df, relation.columns[a.terms.index(v)]):
                return False
    return True


def run_plan(plan: ScreenPlan, catalog: Catalog, mode: str | None = None, share: bool = True, **how) -> DataFrame:
    """Parameters and measures of the passing assignments.

    Steps that differ only by names are computed once (see ``symmetry``).
    """
    from patternmine.plans.symmetry import canonical_key

    for s in plan.screens:
        for b in s.branches:
            require_safe(b)
    survivors: dict[str, DataFrame] = {}
    done: dict = {}
    shown: dict[str, str] = {}
    for s in plan.screens[:-1]:
        key = canonical_key(s, shown) if share else s.name
        if key in done:
            twin = done[key]
            names = survivors[twin.name].columns
            survivors[s.name] = survivors[twin.name].select(*[F.col(c).alias(p.column) for c, p in zip(names, s.params, strict=True)])
            shown[s.name] = shown[twin.name]
            continue
        survivors[s.name] = materialize(run_screen(s, catalog, survivors, **how), mode)
        done[key], shown[s.name] = s, s.name
    final = replace(plan.query, branches=plan.final.branches)
    return evaluate_body(final, catalog, survivors, **how)


def evaluate(q: PatternQuery, catalog: Catalog, plan: ScreenPlan | None = None, with_measure: bool = False, **how) -> DataFrame:
    """Meaning of a query, by any plan; without measures just the assignments."""
    for b in q.branches:
        require_safe(b)
    out = run_plan(plan or single_step(q), catalog, **how)
    return out if with_measure else out.select(*[p.column for p in q.params])


def trace_screens(plan: ScreenPlan, catalog: Catalog) -> list[ScreenTrace]:
    """Run the screens one by one and report values and rows before and after each."""
    survivors: dict[str, DataFrame] = {}
    out = []
    for s in plan.screens[:-1]:
        began = time.time()
        df, unique = answers_to_df(s.params, s.branches, catalog, survivors)
        names = [p.column for p in s.params]
        rows = (df if unique else df.distinct()).groupBy(*names).agg(F.count(F.lit(1)).alias("n_rows"), *s.condition.aggregates())
        test = F.coalesce(s.condition.predicate(), F.lit(False))
        got = rows.agg(
            F.count(F.lit(1)), F.count(F.when(test, 1)), F.coalesce(F.sum("n_rows"), F.lit(0)), F.coalesce(F.sum(F.when(test, F.col("n_rows"))), F.lit(0))
        ).first()
        survivors[s.name] = run_screen(s, catalog, survivors)
        out.append(ScreenTrace(s.name, got[0], got[1], got[2], got[3], time.time() - began))
    return out


def is_safe_plan(plan: ScreenPlan) -> bool:
    return all(safety(b) for s in plan.screens for b in s.branches)
