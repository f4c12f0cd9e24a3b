"""Driver-only tests: safety, containment, legality, search spaces, adaptive decisions."""

from dataclasses import replace

import pytest

from patternmine.conditions import AllOf, AnyOf, Band, CountAtLeast, Ratio, SumAtLeast
from patternmine.model import Match, Param, PatternError, Var, absent, bind, branch, match, pattern, var
from patternmine.operators.shapes import itemset_query, path_query, prefix_chain_plan, side_effect_query, two_leaf_plan, web_words_query, weighted_itemset_query
from patternmine.plans.adaptive import Policy, simulate
from patternmine.plans.containment import contains
from patternmine.plans.legality import check_plan
from patternmine.plans.safety import by_params, safe_sub_bodies, safe_union_choices, safety, sub_bodies
from patternmine.plans.space import plan_space, plan_space_size
from patternmine.plans.static_search import param_set_plans, sequence_plans
from patternmine.plans.steps import Screen, ScreenPlan, make_screen, single_step
from patternmine.plans.symmetry import classes, share_screens
from patternmine.textform import parse


def test_pair_query_sub_bodies():
    q = itemset_query(2, 20, ordered=False)
    assert len(sub_bodies(q.body)) == 2 == len(safe_sub_bodies(q.body))
    assert len(classes([make_screen(q, b.atoms) for b in safe_sub_bodies(q.body)])) == 1
    assert len(safe_sub_bodies(itemset_query(2).body)) == 3


def test_medical_sub_bodies():
    q = side_effect_query(20)
    assert len(sub_bodies(q.body)) == 14
    assert len(safe_sub_bodies(q.body)) == 8
    assert {tuple(sorted(p.name for p in k)): len(v) for k, v in by_params(q.body).items()} == {("symptom",): 3, ("medicine",): 2, ("medicine", "symptom"): 2, (): 1}
    assert len(list(param_set_plans(q))) == 36
    assert ("negation", "disease") in safety(q.body.keep([a for a in q.body.atoms if a.predicate != "diagnoses"])).violations


@pytest.mark.parametrize("n", range(1, 6))
def test_path_sub_bodies(n):
    q = path_query(n)
    safe = safe_sub_bodies(q.body)
    assert len(safe) == 2 ** (n + 1) - 2 ** (n - 1) - 1
    assert sum(bool(b.params) for b in safe) == 2**n - 1
    assert len(prefix_chain_plan(q)) == n + 1
    assert not check_plan(prefix_chain_plan(q))


def test_weighted_and_union():
    weighted = weighted_itemset_query(2).body  # the survey counts the form without a comparison
    assert len(safe_sub_bodies(weighted.keep(weighted.positive))) == 3
    q = web_words_query(20)
    assert [len(safe_sub_bodies(b)) for b in q.branches] == [3, 7, 7]
    best = safe_union_choices(q, frozenset([Param("word_1")]))[0]
    assert [sorted(a.predicate for a in b.atoms) for b in best] == [["in_title"], ["in_anchor"], ["in_title", "link"]]


def test_k_sets_up_to_symmetry():
    for k in (2, 3):
        q = itemset_query(k, ordered=False)
        safe = safe_sub_bodies(q.body)
        assert len(safe) == 2**k - 2
        assert len(classes([make_screen(q, b.atoms) for b in safe])) == k - 1


def test_containment():
    x, y, z = var("x y z")
    p = Param("p")
    one, two = branch(x, [match("arc", p, x)]), branch(x, [match("arc", p, x), match("arc", x, y)])
    assert contains(one, two) and not contains(two, one)
    assert contains(branch(x, [match("arc", p, x), match("arc", p, z)]), one)


def test_legality_and_mutations():
    q = side_effect_query(20)
    plan = two_leaf_plan(q)
    assert not check_plan(plan) and not check_plan(single_step(q))
    first, second, last = plan.screens
    wrong = [
        ScreenPlan(q, (replace(first, condition=CountAtLeast(10)), second, last)),
        ScreenPlan(q, (first, replace(second, name=first.name), last)),
        ScreenPlan(q, (first, second, replace(last, branches=(replace(last.branches[0], atoms=(Match(first.name, (Param("other"),)), *q.body.atoms)),)))),
        ScreenPlan(q, (first, second, replace(last, branches=(last.branches[0].keep([a for a in last.branches[0].atoms if getattr(a, "predicate", "") != "causes"]),)))),
    ]
    rules = [{v.rule for v in check_plan(w)} for w in wrong]
    assert "condition" in rules[0] and "name" in rules[1] and "derivation" in rules[2] and "last" in rules[3]


def test_plan_families_are_legal():
    q = side_effect_query(20)
    assert all(not check_plan(p) for p in param_set_plans(q))
    assert all(not check_plan(p) for p in sequence_plans(q, 2))
    small = itemset_query(2, ordered=False)
    plans = list(plan_space(small, 1))
    assert len(plans) == plan_space_size(small, 1) and all(not check_plan(p) for p in plans)


def test_shared_screens():
    q = itemset_query(2)
    a, b = [x for x in q.body.atoms if isinstance(x, Match)]
    from patternmine.plans.steps import plan_from

    shared = share_screens(plan_from(q, [make_screen(q, [a], "one"), make_screen(q, [b], "two")]))
    assert shared == {"one": "one", "two": "one"}


def test_adaptive_worked_example():
    q = side_effect_query(20)
    order = q.body.atoms
    sizes = {"exhibits": (1000, 100), "treatments": (5000, 100), "exhibits+treatments": (20_000, 100 * 100), "exhibits+treatments+diagnoses": (20_000, 10_000)}
    trace = simulate(order, q.body, sizes, 20, Policy())
    assert [(t.node, t.decision) for t in trace] == [
        ("exhibits", "screen"), ("treatments", "skip"), ("diagnoses", "skip"), ("causes", "skip"),
        ("exhibits+treatments", "screen"), ("exhibits+treatments+diagnoses", "skip"), ("root", "screen"),
    ]
    assert [t.reason for t in trace if t.node in ("diagnoses", "causes")] == ["no parameters", "unsafe"]


def test_conditions():
    assert Band(5, 9).monotone_part() == CountAtLeast(5)
    assert AnyOf((CountAtLeast(3), Band(1, 2))).monotone_part() is None
    assert AllOf((CountAtLeast(3), Band(4, 9))).monotone_part() == AllOf((CountAtLeast(3), CountAtLeast(4)))
    assert Ratio("first", "1/2", 7).monotone_part() == CountAtLeast(7)
    assert CountAtLeast.fraction(0.01, 6059) == CountAtLeast(61)
    with pytest.raises(PatternError):
        CountAtLeast(0)
    assert SumAtLeast(Var("w"), 3).monotone


def test_text_form():
    q = parse("find b where baskets(b, ?item_1), baskets(b, ?item_2), ?item_1 < ?item_2 having count >= 20")
    assert q == itemset_query(2, 20)
    q = parse("find p where has(p, ?s), is(p, d), not causes(d, ?s) or find p where got(p, ?s) having count >= 3 and count <= 9")
    assert len(q.branches) == 2 and q.condition == Band(3, 9)
    with pytest.raises(PatternError):
        parse("find b where p(b having count >= 1")


def test_bind_and_unsafe():
    q = bind(itemset_query(2), Param("item_1"), 7)
    assert [p.name for p in q.params] == ["item_2"]
    x, y = var("x y")
    assert not safety(pattern(x, [absent("r", x, y)], CountAtLeast(1)).body)
    assert Screen("a", (), (q.body,), q.condition).atom == Match("a", ())
