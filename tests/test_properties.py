"""Properties of screens and plans on random relations, against brute force in Python."""

import random
from itertools import combinations

import pytest

from patternmine import Catalog, Policy, frequent_itemsets, mine
from patternmine.conditions import Band, CountAtLeast, SumAtLeast
from patternmine.model import Param, Var, absent, match, pattern
from patternmine.operators.shapes import itemset_query, path_query, prefix_chain_plan, side_effect_query, weighted_itemset_query
from patternmine.plans.safety import safe_sub_bodies
from patternmine.plans.steps import run_plan


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.fixture(scope="module")
def baskets():
    rnd = random.Random(11)
    return {(b, min(rnd.randrange(9), rnd.randrange(9))) for b in range(25) for _ in range(rnd.randint(1, 5))}


def by_basket(baskets):
    held = {}
    for b, i in baskets:
        held.setdefault(b, set()).add(i)
    return held


def counted(baskets, k):
    found = {}
    for items in by_basket(baskets).values():
        for c in combinations(sorted(items), k):
            found[c] = found.get(c, 0) + 1
    return found


@pytest.mark.parametrize("c", [1, 3])
def test_k_sets_against_brute_force(spark, baskets, c):
    cat = Catalog(spark)
    cat.register("baskets", spark.createDataFrame([*baskets, *baskets], "basket int, item int"))  # a bag: copies must not count
    for k in (2, 3):
        expect = {(*s, n) for s, n in counted(baskets, k).items() if n >= c}
        assert rows(mine(itemset_query(k, c), cat, "sequence" if k == 2 else "param_sets")) == expect
    df = spark.createDataFrame(sorted(baskets), "basket int, item int")
    levels = frequent_itemsets(df, c, 3)
    assert [levels[k].count() for k in (1, 2, 3) if k in levels] == [m for k in (1, 2, 3) if (m := sum(n >= c for n in counted(baskets, k).values()))]


def test_band_is_exact(spark, baskets):
    cat = Catalog(spark)
    cat.register("baskets", spark.createDataFrame(sorted(baskets), "basket int, item int"))
    q = itemset_query(2, having=Band(2, 3))
    expect = {(*s, n) for s, n in counted(baskets, 2).items() if 2 <= n <= 3}
    for how in ("single", "sequence", Policy(mode="leaves")):
        assert rows(mine(q, cat, how)) == expect


def test_weighted_pairs_against_brute_force(spark, baskets):
    weights = {b: b % 4 for b, _ in baskets}
    cat = Catalog(spark)
    cat.register("baskets", spark.createDataFrame(sorted(baskets), "basket int, item int"))
    cat.register("importance", spark.createDataFrame(sorted(weights.items()), "basket int, w int"))
    total = {}
    for b, items in by_basket(baskets).items():
        for s in combinations(sorted(items), 2):
            total.setdefault(s, set()).add((b, weights[b]))
    expect = {(*s, t) for s, x in total.items() if (t := sum(w for _, w in x)) >= 4}
    for how in ("single", "param_sets"):
        assert rows(mine(weighted_itemset_query(2, having=SumAtLeast(Var("w"), 4)), cat, how)) == expect


def test_safe_sub_bodies_bound_the_support(spark):
    rnd = random.Random(3)
    pick = lambda n, a, b: [(rnd.randrange(a), rnd.randrange(b)) for _ in range(n)]
    cat = Catalog(spark)
    for name, data in (("exhibits", pick(60, 12, 5)), ("treatments", pick(50, 12, 4)), ("diagnoses", [(p, p % 3) for p in range(11)]), ("causes", pick(5, 3, 5))):
        cat.register(name, spark.createDataFrame(data, "a int, b int"))
    q = side_effect_query(1)
    names = [f"p_{p.name}" for p in q.params]
    whole = [r.asDict() for r in mine(q, cat, "single").collect()]
    assert whole
    for sub in safe_sub_bodies(q.body):
        if not sub.params:
            continue
        small = pattern(sub.head, sub.atoms, CountAtLeast(1))
        mine_names = [f"p_{p.name}" for p in small.params]
        assert set(mine_names) <= set(names)
        bound = {tuple(r[n] for n in mine_names): r["support"] for r in mine(small, cat, "single").collect()}
        assert all(bound[tuple(r[n] for n in mine_names)] >= r["support"] for r in whole)


@pytest.mark.parametrize("n", [0, 1, 2])
def test_path_chain_against_brute_force(spark, n):
    rnd = random.Random(n)
    arcs = {(rnd.randrange(12), rnd.randrange(12)) for _ in range(40)}
    cat = Catalog(spark)
    cat.register("arc", spark.createDataFrame(sorted(arcs), "src int, dst int"))
    alive = {x for x, _ in arcs} | {y for _, y in arcs}
    for _ in range(n):
        alive = {x for x, y in arcs if y in alive}
    support = {}
    for x, y in arcs:
        if n == 0 or y in alive:
            support.setdefault(x, set()).add(y)
    q = path_query(n, 2)
    expect = {(x, len(y)) for x, y in support.items() if len(y) >= 2}
    assert rows(mine(q, cat, "single")) == rows(run_plan(prefix_chain_plan(q), cat)) == expect


def test_negation_with_a_constant_and_nulls(spark):
    cat = Catalog(spark)
    cat.register("has", spark.createDataFrame([(1, "a"), (2, "a"), (3, "a"), (3, "b"), (None, "a"), (4, None)], "p int, s string"))
    cat.register("gone", spark.createDataFrame([(2, "x"), (3, "y"), (None, "x")], "p int, why string"))
    x = Var("x")
    q = pattern(x, [match("has", x, Param("s")), absent("gone", x, "x")], CountAtLeast(1))
    assert rows(mine(q, cat, "single")) == {("a", 2), ("b", 1)}
