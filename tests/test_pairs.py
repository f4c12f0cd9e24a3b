"""Pairs counted by blocks against brute force and against SQL."""

import random
from itertools import combinations

import pytest

from patternmine import Catalog, Policy, mine, pairs
from patternmine.conditions import Band, CountAtLeast
from patternmine.operators.baselines import plain_pairs, prefiltered_pairs
from patternmine.operators.itemsets import blocked_pairs
from patternmine.operators.shapes import itemset_query, weighted_itemset_query
from patternmine.sources.adapters import basket_catalog


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.fixture(scope="module")
def data(spark):
    rnd = random.Random(5)
    words = [f"{c}{i}" for i in range(40) for c in ("é", "z", "A")]
    baskets = {b: sorted({words[min(int(rnd.expovariate(0.06)), 119)] for _ in range(rnd.randrange(1, 40))}) for b in range(120)}
    weight = {b: rnd.randrange(1 << 55) if b % 9 == 0 else rnd.randrange(50) for b in baskets}
    support, total = {}, {}
    for b, items in baskets.items():
        for pair in combinations(sorted(items, key=str.encode), 2):
            support[pair] = support.get(pair, 0) + 1
            total[pair] = total.get(pair, 0) + weight[b]
    listed = spark.createDataFrame([(b, i) for b, items in baskets.items() for i in items], "basket long, item string")
    return listed, spark.createDataFrame(list(weight.items()), "basket long, weight long"), support, total


@pytest.fixture
def many(monkeypatch):
    """Many blocks and passes, small dictionary rows."""
    for name, value in (("BLOCK_PAIRS", 1000), ("PASS_IDS", 9000), ("PASS_TIMES", 1), ("WORDS", 7)):
        monkeypatch.setattr(pairs, name, value)


def test_every_way_counts_the_same_pairs(data, many):
    listed, _, support, _ = data
    want = sorted((*p, n) for p, n in support.items() if n >= 6)
    assert want
    for how in (plain_pairs, prefiltered_pairs, blocked_pairs, lambda df, c: blocked_pairs(df, c, 3)):
        assert rows(how(listed, 6)) == want
    assert rows(plain_pairs(listed, 1)) == sorted((*p, n) for p, n in support.items())
    assert plain_pairs(listed.limit(0), 1).count() == 0
    doubled = listed.unionByName(listed)
    assert rows(plain_pairs(doubled, 6)) == want


def test_queries_are_counted_by_blocks(spark, data, many, monkeypatch):
    listed, weight, support, total = data
    cat = basket_catalog(spark, listed, weight, counted=True)
    asked, count = [], pairs.count_pairs
    monkeypatch.setattr(pairs, "count_pairs", lambda *a, **b: asked.append(1) or count(*a, **b))
    hows = ("single", "param_sets", Policy(mode="always"))
    for how in hows:
        assert rows(mine(itemset_query(2, 6), cat, how)) == sorted((*p, n) for p, n in support.items() if n >= 6)
        assert rows(mine(weighted_itemset_query(2, 100), cat, how)) == sorted((*p, n) for p, n in total.items() if n >= 100)
    assert rows(mine(itemset_query(2, having=Band(4, 6)), cat, "single")) == sorted((*p, n) for p, n in support.items() if 4 <= n <= 6)
    assert len(asked) == 2 * len(hows) + 1


def test_other_shapes_are_joined(spark, data):
    listed, weight, _, _ = data
    cat = basket_catalog(spark, listed, weight, counted=True)
    for q in (itemset_query(3, 6), itemset_query(2, 6, ordered=False)):
        assert pairs.pair_shape(q, cat) is None
    plain = Catalog(spark)
    plain.register("baskets", listed, key=["basket", "item"])
    assert pairs.pair_shape(itemset_query(2, having=CountAtLeast(6)), plain) is None
