"""Plans on small relations: equivalence, edge cases, itemsets, streams."""

import random

import pytest

from patternmine import Catalog, Policy, frequent_itemsets, mine, parse
from patternmine.conditions import SumAtLeast
from patternmine.model import Param, PatternError, Var, match, pattern
from patternmine.operators.baselines import fp_itemsets, plain_pairs, prefiltered_pairs, try_each
from patternmine.operators.itemsets import blocked_pairs
from patternmine.operators.mine import explain
from patternmine.operators.relational import plan_diff
from patternmine.operators.shapes import itemset_query, side_effect_query, weighted_itemset_query
from patternmine.plans.static_search import param_set_plans
from patternmine.plans.steps import can_screen, run_plan, trace_screens

BASKETS = [(1, "a"), (1, "b"), (1, "c"), (2, "a"), (2, "b"), (3, "a"), (3, "c"), (4, "b"), (4, "d"), (5, "e"), (1, "a")]


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.fixture(scope="module")
def medical(spark):
    rnd = random.Random(7)
    cat = Catalog(spark)
    pick = lambda n, a, b: [(rnd.randrange(a), rnd.randrange(b)) for _ in range(n)]
    for name, data in (("exhibits", pick(200, 20, 12)), ("treatments", pick(150, 20, 8)), ("diagnoses", [(p, p % 5) for p in range(18)]), ("causes", pick(25, 5, 12))):
        cat.register(name, spark.createDataFrame(data, "a int, b int"))
    return cat


def test_pairs_agree(spark):
    df = spark.createDataFrame(BASKETS, "basket int, item string").distinct()
    expect = {("a", "b", 2), ("a", "c", 2)}
    cat = Catalog(spark)
    cat.register("baskets", spark.createDataFrame([*BASKETS, (None, "a"), (2, None)], "basket int, item string"))
    for strategy in ("single", "param_sets", "sequence", "auto", "adaptive", Policy(mode="always")):
        assert rows(mine(itemset_query(2, 2), cat, strategy)) == expect, strategy
    assert rows(plain_pairs(df, 2)) == rows(prefiltered_pairs(df, 2)) == rows(blocked_pairs(df, 2, 2)) == expect
    assert {(*r["items"], r["support"]) for r in fp_itemsets(df, 2).collect()} == expect
    assert {k: v.count() for k, v in frequent_itemsets(df, 2, 3).items()} == {1: 3, 2: 2}
    assert rows(mine(parse("find b where baskets(b, ?x), baskets(b, 'b') having count >= 2"), cat, "single")) == {("a", 2), ("b", 3)}


def test_all_plans_agree(spark, medical):
    q = side_effect_query(2)
    expect = mine(q, medical, "single")
    assert expect.count() > 0
    for plan in list(param_set_plans(q))[::4]:
        assert plan_diff(run_plan(plan, medical), expect).count() == 0
    for mode in ("ratio", "never", "always", "leaves", "expected_drop"):
        assert plan_diff(mine(q, medical, Policy(mode=mode)), expect).count() == 0
    assert rows(try_each(q, medical)) == {(r["p_symptom"], r["p_medicine"]) for r in expect.collect()}
    assert "safe sub-bodies" in explain(q, medical, "param_sets")
    assert all(t.rows_out <= t.rows_in for t in trace_screens(next(p for p in param_set_plans(q) if len(p) > 2), medical))


def test_negative_weights_turn_screening_off(spark):
    cat = Catalog(spark)
    cat.register("baskets", spark.createDataFrame(BASKETS, "basket int, item string"))
    cat.register("importance", spark.createDataFrame([(1, 5), (2, -4), (3, 0), (4, 2)], "basket int, w int"))
    q = weighted_itemset_query(2, having=SumAtLeast(Var("w"), 5))
    assert not can_screen(q, cat)
    assert rows(mine(q, cat, "param_sets")) == {("a", "c", 5), ("b", "c", 5)}


def test_errors_and_edges(spark):
    cat = Catalog(spark)
    cat.register("r", spark.createDataFrame([(1, 1), (1, 2)], "a int, b int"))
    cat.register("empty", spark.createDataFrame([], "a int, b int"))
    x, y = Var("x"), Var("y")
    p = Param("p")
    assert rows(mine(pattern(x, [match("r", x, x), match("r", x, p)], itemset_query(2, 1).condition), cat, "single")) == {(1, 1), (2, 1)}
    assert mine(pattern(x, [match("empty", x, p)], itemset_query(2, 1).condition), cat, "single").count() == 0
    for bad in ([match("nope", x, p)], [match("r", x)], [match("r", x, p), match("empty", y, y)]):
        with pytest.raises(PatternError):
            mine(pattern(x, bad, itemset_query(2, 1).condition), cat, "single").count()
    with pytest.raises(PatternError):
        cat.register("arrays", spark.sql("SELECT array(1) AS a"))


def test_stream_counts(spark, tmp_path):
    from patternmine.streaming import read_pair_support, stream_pair_support

    events = [(i, f"2024-01-01 {h:02d}:10:00", u, t) for i, (h, u, t) in enumerate([(0, 1, "view"), (0, 1, "buy"), (0, 2, "view"), (0, 2, "buy"), (1, 1, "view"), (5, 9, "late")])]
    df = spark.createDataFrame(events, "event_id int, ts string, user_id int, event_type string").selectExpr("event_id", "cast(ts as timestamp) ts", "user_id", "event_type")
    df.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "in"))
    q = stream_pair_support(stream, str(tmp_path / "out"), checkpoint=str(tmp_path / "ck"))
    q.processAllAvailable()
    q.stop()
    assert rows(read_pair_support(spark, str(tmp_path / "out"), 2)) == {("buy", "view", 2)}


def test_itemsets_of_any_size(spark, monkeypatch):
    from itertools import combinations

    from patternmine import workloads

    baskets = {1: "abcde", 2: "abcde", 3: "abf", 4: "abf", 5: "ag"}
    found = {s: n for k in range(1, 6) for s in combinations("abcdefg", k) if (n := sum(set(s) <= set(b) for b in baskets.values())) >= 2}
    largest = {s for s in found if not any(set(s) < set(x) for x in found)}
    df = spark.createDataFrame([(b, i) for b, items in baskets.items() for i in items], "basket int, item string")
    monkeypatch.setattr(workloads.A, "basket_brands", lambda spark, d: df)
    assert rows(workloads.w13(spark, "", 2)) == {(len(s), ",".join(s), found[s]) for s in largest}
    assert {(tuple(x for x in r[1:-1] if x), r[-1]) for r in workloads.w3_levels(spark, "", 2).collect()} == set(found.items())


def test_adaptive_runs_leave_nothing_persisted_and_count_once(spark):
    from patternmine import Catalog
    from patternmine.operators.mine import mine
    from patternmine.operators.shapes import itemset_query
    from patternmine.plans.adaptive import run_adaptive

    rows = [(b, i) for b in range(40) for i in range(12) if (b * 7 + i * 3) % 5 < 2]
    cat = Catalog(spark)
    cat.register("baskets", spark.createDataFrame(rows, "basket long, item long"), ["basket", "item"])
    q = itemset_query(2, 5)
    found, run = run_adaptive(q, cat)
    leaves = [t for t in run.trace if t.node == "baskets"]
    assert len(leaves) == 2 and leaves[1].reason.startswith("shared") and leaves[0].ratio == leaves[1].ratio
    # one aggregate above the join: its rows are known to be distinct
    assert found._jdf.queryExecution().optimizedPlan().toString().split("Join")[0].count("Aggregate") == 1
    want = {tuple(r) for r in mine(q, cat, "single").collect()}
    assert {tuple(r) for r in found.collect()} == want and want
    assert spark.sparkContext._jsc.getPersistentRDDs().size() == 0


def test_sums_and_extremes_screen(spark):
    from patternmine import Catalog
    from patternmine.conditions import MaxAtLeast, MinAtMost, SumAtLeast
    from patternmine.model import Var
    from patternmine.operators.mine import choose, mine
    from patternmine.operators.shapes import weighted_itemset_query

    rows = [(b, i) for b in range(60) for i in range(30) if (b + i * i) % 7 == 0 or i < 4]
    cat = Catalog(spark)
    cat.register("baskets", spark.createDataFrame(rows, "basket long, item long"), ["basket", "item"])
    cat.register("importance", spark.createDataFrame([(b, b % 11) for b in range(60)], "basket long, weight long"), ["basket", "weight"], key=["basket"])
    for having in (SumAtLeast(Var("w"), 200), MaxAtLeast(Var("w"), 10), MinAtMost(Var("w"), 0)):
        q = weighted_itemset_query(2, having=having)
        want = {tuple(r) for r in mine(q, cat, "single").collect()}
        for how in ("auto", "param_sets", "sequence", "adaptive"):
            assert {tuple(r) for r in mine(q, cat, how).collect()} == want
    assert len(choose(weighted_itemset_query(2, having=SumAtLeast(Var("w"), 200)), cat, "auto")) > 1


def test_rules_from_sets_against_brute_force(spark):
    from fractions import Fraction
    from itertools import combinations

    from patternmine.operators.itemsets import frequent_itemsets
    from patternmine.operators.rules import set_rules

    baskets = [{"a", "b", "c", "d"}] * 4 + [{"a", "b", "c"}] * 3 + [{"a", "d"}, {"b"}, {"c", "d"}]
    df = spark.createDataFrame([(k, i) for k, b in enumerate(baskets) for i in b], "basket long, item string")
    count = lambda s: sum(set(s) <= b for b in baskets)
    want = set()
    for k in (2, 3, 4):
        for s in combinations("abcd", k):
            for right in s:
                left = [x for x in s if x != right]
                if count(s) >= 3 and count(s) * 5 >= count(left) * 3:
                    want.add((k, ",".join(left), right, count(s), count(left), count(right)))
    assert {tuple(r) for r in set_rules(frequent_itemsets(df, 3), Fraction(3, 5)).collect()} == want
