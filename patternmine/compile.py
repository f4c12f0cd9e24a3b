"""From a conjunctive body to one declarative DataFrame plan.

The compiler decides only what Catalyst cannot know: set semantics, which atoms
are merely existential (they become semi-joins instead of multiplying rows),
where survivors of earlier screens attach, and a join order that never makes a
cross product.  Physical strategy is left to Catalyst and AQE.
"""

from __future__ import annotations

import operator
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternmine.catalog import Catalog
from patternmine.conditions import Condition
from patternmine.model import Absent, Branch, Compare, Lit, Match, PatternError, PatternQuery
from patternmine.pairs import pair_shape, pairs_of_query
from patternmine.sources.scratch import store

_OPS = {"<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge, "=": operator.eq, "!=": operator.ne}


@dataclass
class Node:
    """A relation under construction: its rows, its columns and the keys that hold in it."""

    df: DataFrame
    columns: frozenset[str]
    keys: list[tuple[frozenset[str], frozenset[str]]]
    rows: int | None = None


def _value(term) -> Column:
    return F.lit(term.value) if isinstance(term, Lit) else F.col(term.column)


def comparison(c: Compare) -> Column:
    return _OPS[c.op](_value(c.left), _value(c.right))


def _columns(symbols) -> frozenset[str]:
    return frozenset(s.column for s in symbols)


def typecheck(branches, catalog: Catalog, known: dict[str, DataFrame] | None = None) -> dict[str, str]:
    """Every symbol must see one family of types; returns column -> type name."""
    seen: dict[str, str] = {}
    families = {"tinyint": "number", "smallint": "number", "int": "number", "bigint": "number", "float": "number", "double": "number"}
    for b in branches:
        for a in b.atoms:
            if isinstance(a, Compare) or (known and a.predicate in known):
                continue
            relation = catalog[a.predicate]
            if len(a.terms) != len(relation.columns):
                raise PatternError(f"{a.predicate} has {len(relation.columns)} columns, not {len(a.terms)}")
            kinds = dict(relation.df.dtypes)
            for t, c in zip(a.terms, relation.columns, strict=True):
                if isinstance(t, Lit):
                    continue
                kind = "number" if kinds[c].startswith("decimal") else families.get(kinds[c], kinds[c])
                if seen.setdefault(t.column, kind) != kind:
                    raise PatternError(f"{t.name}: {seen[t.column]} in one place, {kind} in another")
    return seen


def atom_node(atom: Match | Absent, catalog: Catalog) -> Node:
    """Select, filter and rename the columns of one atom; still a set afterwards."""
    relation = catalog[atom.predicate]
    if len(atom.terms) != len(relation.columns):
        raise PatternError(f"{atom.predicate} has {len(relation.columns)} columns, not {len(atom.terms)}")
    df, first = relation.df, {}
    for term, name in zip(atom.terms, relation.columns, strict=True):
        if isinstance(term, Lit):
            df = df.filter(F.col(name) == F.lit(term.value))
        elif term in first:
            df = df.filter(F.col(name) == F.col(first[term]))
        else:
            first[term] = name
    df = df.select(*[F.col(c).alias(t.column) for t, c in first.items()])
    columns = _columns(first)
    keys = [(columns, columns)]
    if relation.key:
        held = {c: t for t, c in zip(atom.terms, relation.columns, strict=True)}
        keys.append((_columns(t for k in relation.key if not isinstance(t := held[k], Lit)), columns))
    return Node(df, columns, keys, relation.rows)


def denied(a: Absent, df: DataFrame, catalog: Catalog) -> DataFrame:
    """The rows of a negated atom that an anti-join with ``df`` can meet.

    A view may have many more rows than are asked for (each of its atoms joined
    on all values), so its body starts from the rows at hand.
    """
    relation = catalog[a.predicate]
    terms = list(a.terms)
    if relation.body is None or any(isinstance(t, Lit) for t in terms) or len(set(terms)) < len(terms):
        return atom_node(a, catalog).df
    head = relation.body.head
    asked = df.select(*[F.col(t.column).alias(h.column) for t, h in zip(terms, head, strict=True)]).distinct()
    inner = catalog.plus("__asked", asked, [h.column for h in head])
    found, _ = body_to_df(relation.body.plus([Match("__asked", tuple(head))]), inner)
    return found.select(*[F.col(h.column).alias(t.column) for t, h in zip(terms, head, strict=True)])


def _determines(kept: frozenset[str], keys, everything: frozenset[str]) -> bool:
    """Whether dropping the other columns leaves a set (closure under the known keys)."""
    closed, grew = set(kept), True
    while grew:
        grew = False
        for key, implied in keys:
            if key <= closed and not implied <= closed and key != implied:
                closed |= implied
                grew = True
    return everything <= closed


def _needed(i: int, nodes: list[Node], base: frozenset[str]) -> frozenset[str]:
    others = frozenset().union(*[n.columns for j, n in enumerate(nodes) if j != i]) if len(nodes) > 1 else frozenset()
    return nodes[i].columns & (base | others)


def _reduce_existential(nodes: list[Node], base: frozenset[str]) -> list[Node]:
    """Fold atoms that contribute no column of their own into a neighbour as a semi-join."""
    nodes = list(nodes)
    while len(nodes) > 1:
        for i in range(len(nodes) - 1, -1, -1):
            need = _needed(i, nodes, base)
            host = next((j for j in range(len(nodes)) if j != i and need and need <= nodes[j].columns), None)
            if host is not None:
                on = sorted(need)
                n = nodes[host]
                nodes[host] = Node(n.df.join(nodes[i].df.select(*on), on, "left_semi"), n.columns, n.keys, n.rows)
                del nodes[i]
                break
        else:
            return nodes
    return nodes


def pick_order(nodes: list[Node], fixed: bool = False) -> list[int]:
    """Left-deep order: smallest known relation first, then always a connected one."""
    left = list(range(len(nodes)))
    size = lambda i: (nodes[i].rows if nodes[i].rows is not None else 1 << 62, i)
    order = [left.pop(0)] if fixed else [min(left, key=size)]
    left = [i for i in left if i not in order]
    bound = set(nodes[order[0]].columns)
    while left:
        linked = [i for i in left if nodes[i].columns & bound]
        # a relation whose key is bound multiplies no row
        grows = lambda i: not any(k and k <= bound for k, _ in nodes[i].keys)
        nxt = (linked or left)[0] if fixed else min(linked or left, key=lambda i: (grows(i), -len(nodes[i].columns & bound), *size(i)))
        order.append(nxt)
        left.remove(nxt)
        bound |= nodes[nxt].columns
    return order


def body_to_df(
    b: Branch,
    catalog: Catalog,
    survivors: dict[str, DataFrame] | None = None,
    allow_cross: bool = False,
    fixed_order: bool = False,
) -> tuple[DataFrame, bool]:
    """Rows (parameters, head) of one body, and whether they are already distinct."""
    survivors = survivors or {}
    typecheck([b], catalog, survivors)
    params = frozenset(p.column for p in b.params)
    wanted = params | _columns(b.head)
    nodes = [atom_node(a, catalog) for a in b.positive if a.predicate not in survivors]
    pending_screens = [(survivors[a.predicate], sorted(_columns(a.terms)), a) for a in b.positive if a.predicate in survivors]
    pending_compares = [a for a in b.atoms if isinstance(a, Compare)]
    pending_absent = [a for a in b.atoms if isinstance(a, Absent)]
    if not nodes:
        raise PatternError("a body needs a positive atom")

    def settle(node: Node) -> Node:
        """Apply whatever has become applicable at this node."""
        df = node.df
        for s in list(pending_screens):
            frame, on, atom = s
            if set(on) <= node.columns:
                named = frame.select(*[F.col(c).alias(t.column) for c, t in zip(frame.columns, atom.terms, strict=False)])
                df = df.join(named, on, "left_semi")
                pending_screens.remove(s)
        for c in list(pending_compares):
            if _columns(c.symbols) <= node.columns:
                df = df.filter(comparison(c))
                pending_compares.remove(c)
        for a in list(pending_absent):
            on = _columns(a.symbols)
            if on and on <= node.columns:
                df = df.join(denied(a, df, catalog), sorted(on), "left_anti")
                pending_absent.remove(a)
        return Node(df, node.columns, node.keys, node.rows)

    def base() -> frozenset[str]:
        later = [_columns(c.symbols) for c in pending_compares] + [_columns(a.symbols) for a in pending_absent]
        return wanted.union(*later, *[frozenset(on) for _, on, _ in pending_screens])

    nodes = [settle(n) for n in nodes]
    nodes = _reduce_existential(nodes, base())
    order = pick_order(nodes, fixed_order)
    now, rest = nodes[order[0]], [nodes[i] for i in order[1:]]
    unique = True
    while True:
        now = settle(now)
        ahead = base().union(*[n.columns for n in rest])
        kept = now.columns & ahead
        if kept != now.columns:
            unique = unique and _determines(kept, now.keys, now.columns)
            now = Node(now.df.select(*sorted(kept)), kept, now.keys, now.rows)
        if not rest:
            break
        nxt = rest.pop(0)
        on = sorted(now.columns & nxt.columns)
        if not on and not allow_cross:
            raise PatternError("the body is not connected; pass allow_cross=True to pair everything")
        joined = now.df.join(nxt.df, on) if on else now.df.crossJoin(nxt.df)
        now = Node(joined, now.columns | nxt.columns, now.keys + nxt.keys, None)
    left = [*pending_compares, *pending_absent, *[s[2] for s in pending_screens]]
    if left:
        raise PatternError(f"unbound symbols in {left}")
    ordered = [p.column for p in sorted(b.params, key=lambda p: p.name)] + [h.column for h in dict.fromkeys(b.head)]
    return now.df.select(*ordered), unique


def answers_to_df(params, branches, catalog: Catalog, survivors=None, **how) -> tuple[DataFrame, bool]:
    """Distinct-able rows of a union: parameters, then (tag, head) when there are several bodies."""
    names = [p.column for p in params]
    if len(branches) == 1:
        b = branches[0]
        df, unique = body_to_df(b, catalog, survivors, **how)
        return df.select(*names, *[h.column for h in dict.fromkeys(b.head)]), unique
    parts = []
    for b in branches:
        df, _ = body_to_df(b, catalog, survivors, **how)
        heads = [F.col(h.column).cast("string").alias(f"h_{i}") for i, h in enumerate(b.head)]
        parts.append(df.select(*names, F.lit(b.tag).alias("h_tag"), *heads))
    return reduce(DataFrame.unionByName, parts), False


def finish(df: DataFrame, unique: bool, params, condition: Condition) -> DataFrame:
    """Group by the parameters, aggregate, test: one code path for every condition."""
    names = [p.column for p in params]
    rows = df if unique else df.distinct()
    return rows.groupBy(*names).agg(*condition.aggregates()).filter(condition.predicate())


def _counted(query: PatternQuery, shape, survivors: dict[str, DataFrame]) -> DataFrame:
    """A query on pairs of items, counted by blocks; an item is needed if it survives on either side."""
    relation, weights, small, large = shape
    rows = relation.df.select(*[F.col(c).alias(n) for c, n in zip(relation.columns, ("basket", "item"), strict=True)])
    if weights:
        rows = rows.join(weights.df.select(*[F.col(c).alias(n) for c, n in zip(weights.columns, ("basket", "weight"), strict=True)]), "basket")
    screens = [(survivors[a.predicate], a.terms) for a in query.body.positive if a.predicate in survivors]
    single = {p: [f.select(F.col(f.columns[0]).alias("item")) for f, terms in screens if terms == (p,)] for p in (small, large)}
    if all(single.values()):
        rows = rows.join(reduce(DataFrame.unionByName, [reduce(lambda a, b: a.join(b, "item", "left_semi"), fs) for fs in single.values()]), "item", "left_semi")
    out = pairs_of_query(query, store(rows), small, large)
    for frame, terms in screens:
        on = [t.column for t in terms]
        out = out.join(frame.select(*[F.col(c).alias(t) for c, t in zip(frame.columns, on, strict=False)]), on, "left_semi")
    return out.select(*[p.column for p in query.params], *query.condition.measures())


def evaluate_body(query: PatternQuery, catalog: Catalog, survivors=None, **how) -> DataFrame:
    """Parameters and measures of all passing assignments, in one step."""
    shape = pair_shape(query, catalog, survivors or {})
    if shape:
        return _counted(query, shape, survivors or {})
    df, unique = answers_to_df(query.params, query.branches, catalog, survivors, **how)
    condition = query.condition
    if not condition.needs:
        return finish(df, unique, query.params, condition)
    names = [p.column for p in query.params]
    rows = df if unique else df.distinct()
    out = rows.groupBy(*names).agg(*condition.aggregates())
    for a in (a for a in query.answers if a.name in condition.needs):
        other, once = answers_to_df(a.params, a.branches, catalog, survivors, **how)
        on = [p.column for p in a.params]
        counted = (other if once else other.distinct()).groupBy(*on).agg(F.count(F.lit(1)).alias(f"support_{a.name}"))
        out = out.join(counted, on, "left") if on else out.crossJoin(counted)
        out = out.withColumn(f"support_{a.name}", F.coalesce(F.col(f"support_{a.name}"), F.lit(0).cast("long")))
    return out.filter(condition.predicate())
