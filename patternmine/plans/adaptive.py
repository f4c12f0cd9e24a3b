"""Screening decided at run time, from the sizes of intermediate results.

The join order is fixed first.  After each node is computed, the policy sees
how many tuples there are per parameter assignment and decides whether to
screen there.  The root is always screened.  Each mid-join screen is a legal
step on the atoms joined so far, so the answer is the same under every policy.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, replace
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.catalog import Catalog
from patternmine.compile import _determines, answers_to_df, atom_node, comparison, denied, evaluate_body, finish, pick_order
from patternmine.model import Absent, Branch, Compare, Match, Param, PatternError, PatternQuery
from patternmine.pairs import pair_shape, pairs_of_query
from patternmine.plans.cost import CostModel
from patternmine.plans.safety import require_safe, safe_union_choices, safety
from patternmine.plans.stats import Profile
from patternmine.plans.steps import Screen, can_screen, make_union_screen, run_screen
from patternmine.sources.scratch import store


@dataclass(frozen=True)
class NodeTrace:
    node: str
    params: tuple[str, ...]
    rows: int | None
    assignments: int | None
    ratio: float | None
    history_min: float | None
    decision: str
    reason: str
    seconds: float = 0.0


@dataclass(frozen=True)
class Policy:
    """When to screen.

    ``mode``: "ratio" compares tuples per assignment with the threshold at the
    first node of a parameter set and with earlier nodes afterwards;
    "expected_drop" screens when at least ``drop`` of the rows would go;
    "never", "leaves" and "always" are baselines.
    ``alpha`` scales the first test (below 1 asks for a clearly lower ratio),
    ``beta`` the repeat test.  ``assignments``: "product" divides by the product
    of the surviving values per parameter at the first node of a set,
    "observed" by the distinct tuples seen.
    """

    mode: str = "ratio"
    alpha: float = 1.0
    beta: float = 0.7
    drop: float = 0.2
    assignments: str = "product"

    def first_seen(self, ratio: float, c: int) -> bool:
        return ratio < self.alpha * c

    def seen_before(self, ratio: float, history: list[float]) -> bool:
        return ratio < self.beta * min(history)

    def decide(self, ratio: float, c: int | None, history: list[float], leaf: bool, dropped: float | None) -> tuple[bool, str]:
        if self.mode == "never":
            return False, "policy never"
        if self.mode == "always":
            return True, "policy always"
        if self.mode == "leaves":
            return leaf, "policy leaves"
        if self.mode == "expected_drop" or c is None:
            return dropped is not None and dropped >= self.drop, f"{dropped or 0:.3f} of the rows would go"
        if history:
            return self.seen_before(ratio, history), f"{ratio:.2f} against {min(history):.2f} before"
        return self.first_seen(ratio, c), f"{ratio:.2f} tuples an assignment against {c}"


def screenable(atoms, b: Branch) -> tuple[bool, str]:
    """Whether a node over these atoms may be screened, and if not, why."""
    sub = Branch(b.head, tuple(atoms), b.tag)
    if not sub.params:
        return False, "no parameters"
    if not safety(sub):
        return False, "unsafe"
    return True, ""


def simulate(order, b: Branch, sizes: dict, c: int, policy: Policy = Policy()) -> list[NodeTrace]:
    """Decisions for given sizes, without Spark: ``sizes[node] = (rows, assignments)``.

    Nodes are named by the atoms they join, e.g. ``"bought"`` or ``"bought+priced"``.
    """
    trace, history = [], {}
    named = {getattr(a, "predicate", "compare"): a for a in order}

    def look(name, atoms, leaf):
        ok, why = screenable(atoms, b)
        params = tuple(sorted(p.name for a in atoms for p in a.symbols if isinstance(p, Param)))
        params = tuple(dict.fromkeys(params))
        if not ok:
            trace.append(NodeTrace(name, params, None, None, None, None, "skip", why))
            return
        rows, assigns = sizes[name]
        ratio = rows / max(assigns, 1)
        before = history.setdefault(params, [])
        yes, why = policy.decide(ratio, c, before, leaf, None)
        trace.append(NodeTrace(name, params, rows, assigns, ratio, min(before, default=None), "screen" if yes else "skip", why))
        before.append(ratio)

    for n, a in named.items():
        look(n, [a], True)
    names = list(named)
    for k in range(2, len(names)):
        look("+".join(names[:k]), [named[n] for n in names[:k]], False)
    trace.append(NodeTrace("root", tuple(sorted(p.name for p in b.params)), None, None, None, None, "screen", "root"))
    return trace


class AdaptiveRun:
    """State of one adaptive evaluation; ``result`` and ``trace`` are its outcome."""

    def __init__(self, q: PatternQuery, catalog: Catalog, order: list[Match] | None, policy: Policy):
        self.q, self.catalog, self.policy = q, catalog, policy
        self.branch = q.body
        require_safe(self.branch)
        self.condition = q.condition.monotone_part() if can_screen(q, catalog) else None
        self.c = CostModel(catalog, Profile()).threshold(self.condition, self.branch) if self.condition is not None else None
        self.history: dict[tuple[str, ...], list[float]] = {}
        self.values: dict[str, int] = {}
        self.trace: list[NodeTrace] = []
        self.shared: dict = {}
        self.order = order or self._order()

    def _order(self) -> list[Match]:
        atoms = list(self.branch.positive)
        order = [atoms[i] for i in pick_order([atom_node(a, self.catalog) for a in atoms])]
        weights = set(self.condition.columns) if self.condition is not None else set()
        # a weight bound late would leave nothing to screen before the root
        return sorted(order, key=lambda a: not weights & a.symbols)

    def measure(self, df: DataFrame, params: list[str], unique: bool) -> tuple[int, int, float | None, list[int]]:
        """(rows, observed assignments, share of rows in failing groups, values per parameter), one job."""
        heads = [h.column for h in dict.fromkeys(self.branch.head)]
        tuples = df.select(*params, *heads)
        tuples = tuples if unique else tuples.distinct()
        groups = tuples.groupBy(*params).agg(F.count(F.lit(1)).alias("n_rows"), *self.condition.aggregates())
        passing = F.coalesce(self.condition.predicate(), F.lit(False))
        got = groups.agg(
            F.coalesce(F.sum("n_rows"), F.lit(0)), F.count(F.lit(1)), F.coalesce(F.sum(F.when(~passing, F.col("n_rows"))), F.lit(0)), *[F.approx_count_distinct(p, 0.02) for p in params]
        ).first()
        values = [got[1]] if len(params) == 1 else list(got[3:])
        return got[0], got[1], (got[2] / got[0] if got[0] else None), values

    def _shape(self, a: Match):
        """Equal for atoms that differ only in the names of their parameters."""
        return a.predicate, tuple("parameter" if isinstance(t, Param) else t for t in a.terms), len(a.symbols)

    def leaf(self, a: Match):
        """The visited leaf of an atom; of atoms equal up to parameter names one is measured and screened."""
        node = atom_node(a, self.catalog)
        twin = self.shared.get(self._shape(a))
        if twin is None:
            df = self.visit(node.df, [a], a.predicate, True, node.keys, node.columns)
            self.shared[self._shape(a)] = (a, df, self.trace[-1])
            return node, df
        other, df, seen = twin
        params = tuple(sorted(t.column for t in a.symbols if isinstance(t, Param)))
        self.trace.append(replace(seen, params=params, reason=f"shared: {seen.reason}", seconds=0.0))
        if len(params) == 1 and params[0] not in self.values and len(seen.params) == 1 and seen.params[0] in self.values:
            self.values[params[0]] = self.values[seen.params[0]]
        return node, df.select(*[F.col(t.column).alias(s.column) for t, s in dict(zip(other.terms, a.terms, strict=True)).items() if hasattr(t, "column")])

    def visit(self, df: DataFrame, atoms, name: str, leaf: bool, keys, columns) -> DataFrame:
        began = time.time()
        ok, why = screenable(atoms, self.branch)
        params = sorted({s.column for a in atoms for s in a.symbols if isinstance(s, Param)})
        if self.condition is None and ok:
            ok, why = False, "no monotone condition"
        if ok and any(v.column not in df.columns for v in self.condition.columns):
            ok, why = False, "the weight is not bound yet"
        if not ok:
            self.trace.append(NodeTrace(name, tuple(params), None, None, None, None, "skip", why))
            return df
        unique = _determines(frozenset(params) | {h.column for h in self.branch.head}, keys, columns)
        rows, observed, dropped, values = self.measure(df, params, unique)
        key = tuple(params)
        history = self.history.setdefault(key, [])
        seen = observed
        if not history and self.policy.assignments == "product":
            seen = 1
            for p, v in zip(params, values, strict=True):
                seen *= max(1, self.values.get(p, v))
        ratio = rows / max(seen, 1)
        yes, why = self.policy.decide(ratio, self.c, history, leaf, dropped)
        after = rows / max(observed, 1)
        if yes:
            heads = list(dict.fromkeys(self.branch.head))
            tuples = df.select(*params, *[h.column for h in heads])
            ps = tuple(Param(p[2:]) for p in params)
            alive = finish(tuples, unique, ps, self.condition).select(*params)
            df = store(df.join(alive, params, "left_semi"))
            rows2, observed2, _, values = self.measure(df, params, unique)
            after = rows2 / max(observed2, 1)
        if len(params) == 1:
            self.values[params[0]] = values[0]
        self.trace.append(NodeTrace(name, key, rows, seen, ratio, min(history, default=None), "screen" if yes else "skip", why, time.time() - began))
        history.append(after)
        return df

    def _counted(self, df: DataFrame, item: Match, shape) -> DataFrame:
        """The root of a query on pairs, by blocks: what is screened on one side holds for the other, which has the same atoms."""
        self.trace.append(NodeTrace("root", tuple(sorted(p.column for p in self.branch.params)), None, None, None, None, "screen", "root"))
        columns = {"basket": item.terms[0].column, "item": item.terms[1].column} | ({"weight": self.q.condition.of.column} if shape[1] else {})
        self.result = pairs_of_query(self.q, store(df.select(*[F.col(c).alias(n) for n, c in columns.items()])), *shape[2:])
        return self.result

    def run(self) -> DataFrame:
        b = self.branch
        pending = [a for a in b.atoms if not isinstance(a, Match)]
        leaves = []
        keys: list = []
        for a in self.order:
            node, df = self.leaf(a)
            leaves.append((a, df, node))
        for a in pending:
            if isinstance(a, Absent):
                self.trace.append(NodeTrace(f"not {a.predicate}", (), None, None, None, None, "skip", screenable([a], b)[1] or "unsafe"))
        (first, df, node), rest = leaves[0], leaves[1:]
        keys, bound = list(node.keys), node.columns
        joined: list = [first]
        name = first.predicate
        wanted = {p.column for p in b.params} | {h.column for h in b.head}

        def settle(df):
            nonlocal name
            for a in list(pending):
                on = {s.column for s in a.symbols}
                if on <= set(df.columns):
                    df = df.filter(comparison(a)) if isinstance(a, Compare) else df.join(denied(a, df, self.catalog), sorted(on), "left_anti")
                    pending.remove(a)
                    joined.append(a)
                    name += "+" + getattr(a, "predicate", "compare")
            return df

        df = settle(df)
        shape = pair_shape(self.q, self.catalog)
        while rest:
            if shape and len(rest) == 1 and isinstance(rest[0][0].terms[1], Param):
                return self._counted(df, first if isinstance(first.terms[1], Param) else joined[-1], shape)
            # a comparison or negation bound by this join is applied at the same node
            k = next((i for i, (_, leaf, _) in enumerate(rest) if set(leaf.columns) & set(df.columns)), None)
            if k is None:
                raise PatternError("the body is not connected")
            a, leaf, node = rest.pop(k)
            on = sorted(set(leaf.columns) & set(df.columns))
            df = df.join(leaf, on)
            keys, bound = keys + node.keys, bound | node.columns
            joined.append(a)
            name += "+" + a.predicate
            if rest or any(isinstance(p, Absent) for p in pending):
                before = [p for p in pending if isinstance(p, Absent)]
                pending[:] = [p for p in pending if not isinstance(p, Absent)]
                df = settle(df)
                pending += before
                later = {s.column for p in pending for s in p.symbols}.union(*[leaf.columns for _, leaf, _ in rest]) if pending or rest else set()
                kept = frozenset(set(df.columns) & (wanted | later))
                df = df.select(*sorted(kept))
                if not _determines(kept, keys, bound):
                    df, keys, bound = df.distinct(), [(kept, kept)], kept
                df = self.visit(store(df), list(joined), name, False, keys, bound)
        df = settle(df)
        self.trace.append(NodeTrace("root", tuple(sorted(p.column for p in b.params)), None, None, None, None, "screen", "root"))
        columns = [p.column for p in self.q.params] + [h.column for h in dict.fromkeys(b.head)]
        self.result = finish(df.select(*columns), _determines(frozenset(columns), keys, bound), self.q.params, self.q.condition)
        return self.result


class AdaptiveUnion:
    """Adaptive evaluation of a union: a node is one safe sub-body for each branch over one set of parameters.

    Nodes go from few parameters to many, each on the survivors so far; the same
    policy decides, from head tuples per assignment over all branches, and the
    root is the whole union.
    """

    def __init__(self, q: PatternQuery, catalog: Catalog, policy: Policy):
        self.q, self.catalog, self.policy = q, catalog, policy
        for b in q.branches:
            require_safe(b)
        self.trace: list[NodeTrace] = []

    def run(self) -> DataFrame:
        q, done, survivors = self.q, [], {}
        condition = q.condition.monotone_part() if can_screen(q, self.catalog) else None
        c = CostModel(self.catalog, Profile()).threshold(condition, q.branches[0]) if condition is not None else None
        sets = [frozenset(x) for k in range(1, len(q.params) + 1) for x in combinations(q.params, k)]
        history: dict = {}
        for ps in sets:
            choices = [x for x in safe_union_choices(q, ps) if x != tuple(q.branches)]
            names = tuple(sorted(p.column for p in ps))
            name = "+".join(sorted({a.predicate for b in (choices or [q.branches])[0] for a in b.positive}))
            if condition is None or not choices:
                self.trace.append(NodeTrace(name, names, None, None, None, None, "skip", "no monotone condition" if condition is None else "no safe choice in each branch"))
                continue
            began = time.time()
            screen = make_union_screen(q, choices[0], f"ok_{'_'.join(names)}").using(done)
            df, unique = answers_to_df(screen.params, screen.branches, self.catalog, survivors)
            groups = (df if unique else df.distinct()).groupBy(*[p.column for p in screen.params]).agg(F.count(F.lit(1)).alias("n_rows"), *condition.aggregates())
            failing = ~F.coalesce(condition.predicate(), F.lit(False))
            got = groups.agg(F.coalesce(F.sum("n_rows"), F.lit(0)), F.count(F.lit(1)), F.coalesce(F.sum(F.when(failing, F.col("n_rows"))), F.lit(0))).first()
            ratio, before = got[0] / max(got[1], 1), history.setdefault(len(ps), [])
            yes, why = self.policy.decide(ratio, c, before, len(ps) == 1, got[2] / got[0] if got[0] else None)
            if yes:
                survivors[screen.name] = store(run_screen(screen, self.catalog, survivors))
                done.append(screen)
            self.trace.append(NodeTrace(name, names, got[0], got[1], ratio, min(before, default=None), "screen" if yes else "skip", why, time.time() - began))
        self.trace.append(NodeTrace("root", tuple(sorted(p.column for p in q.params)), None, None, None, None, "screen", "root"))
        final = Screen("result", q.params, q.branches, q.condition).using(done)
        return evaluate_body(replace(q, branches=final.branches), self.catalog, survivors)


def run_adaptive(
    q: PatternQuery,
    catalog: Catalog,
    order: list[Match] | None = None,
    policy: Policy | str = Policy(),
) -> tuple[DataFrame, AdaptiveRun | AdaptiveUnion]:
    """Lazy result and the run with its trace.  Tables on the way are stored in the shared folder."""
    policy = Policy(mode=policy) if isinstance(policy, str) else policy
    run = AdaptiveRun(q, catalog, order, policy) if len(q.branches) == 1 else AdaptiveUnion(q, catalog, policy)
    return run.run(), run


def trace_frame(spark, trace: list[NodeTrace]) -> DataFrame:
    schema = "node string, params array<string>, rows bigint, assignments bigint, ratio double, history_min double, decision string, reason string, seconds double"
    return spark.createDataFrame([(t.node, list(t.params), t.rows, t.assignments, t.ratio, t.history_min, t.decision, t.reason, t.seconds) for t in trace], schema)


