"""One call that picks a strategy, and a report of what it did."""

from __future__ import annotations

import time
from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import DataFrame

from patternmine.catalog import Catalog
from patternmine.model import PatternError, PatternQuery
from patternmine.plans.adaptive import Policy, run_adaptive
from patternmine.plans.cost import CostModel
from patternmine.plans.safety import by_params, require_safe
from patternmine.plans.static_search import search_by_param_sets, search_by_sequences
from patternmine.plans.stats import profile
from patternmine.plans.steps import ScreenPlan, can_screen, run_plan, single_step

#: a screen must be expected to drop this share of rows before "auto" uses it
LEAST_DROP = 0.2


def choose(q: PatternQuery, catalog: Catalog, strategy: str | ScreenPlan = "auto") -> ScreenPlan:
    """The static plan a strategy stands for."""
    if isinstance(strategy, ScreenPlan):
        return strategy
    if strategy == "single":
        return single_step(q)
    if strategy == "param_sets":
        return search_by_param_sets(q, catalog)
    if strategy == "sequence":
        return search_by_sequences(q, catalog)
    if strategy == "auto":
        if not can_screen(q, catalog) or all(len(b.atoms) == 1 for b in q.branches):
            return single_step(q)
        cost = CostModel(catalog, profile(q, catalog))
        plan = search_by_param_sets(q, catalog, cost)
        drops = [1 - max(cost.kept_share(b, s.condition, {}) for b in s.branches) for s in plan.screens[:-1]]
        return plan if any(d >= LEAST_DROP for d in drops) else single_step(q)
    raise PatternError(f"unknown strategy {strategy}")


def mine(q: PatternQuery, catalog: Catalog, strategy: str | ScreenPlan | Policy = "auto", mode: str | None = None) -> DataFrame:
    """Passing assignments with their measures.

    strategy: "auto", "single", "param_sets", "sequence", "adaptive", a
    ``Policy`` or a ``ScreenPlan``.
    """
    for b in q.branches:
        require_safe(b)
    if strategy == "adaptive" or isinstance(strategy, Policy):
        return run_adaptive(q, catalog, policy=strategy if isinstance(strategy, Policy) else Policy())[0]
    return run_plan(choose(q, catalog, strategy), catalog, mode=mode)


def explain(q: PatternQuery, catalog: Catalog, strategy="auto") -> str:
    """Safe sub-bodies, the chosen plan and its estimated cost, as text."""
    lines = []
    for i, b in enumerate(q.branches):
        for ps, subs in sorted(by_params(b).items(), key=lambda x: sorted(p.name for p in x[0])):
            lines.append(f"branch {i}, parameters {{{', '.join(sorted(p.name for p in ps))}}}: {len(subs)} safe sub-bodies")
    plan = choose(q, catalog, strategy)
    cost = CostModel(catalog, profile(q, catalog))
    lines.append(f"plan of {len(plan)} steps, estimated cost {cost.estimate(plan):.3g}")
    for s in plan.screens:
        bodies = " or ".join(" and ".join(getattr(a, "predicate", f"{a.symbols and 'compare'}") for a in b.atoms) for b in s.branches)
        lines.append(f"  {s.name}({', '.join(p.name for p in s.params)}): {bodies}")
    return "\n".join(lines)


@dataclass(frozen=True)
class Timing:
    plan: str
    seconds: float
    rows: int


def compare(plans: Mapping[str, DataFrame]) -> list[Timing]:
    """Run results one after another (full computation, rows counted)."""
    out = []
    for name, df in plans.items():
        began = time.time()
        rows = df.count()
        out.append(Timing(name, time.time() - began, rows))
    return out
