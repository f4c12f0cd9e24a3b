"""patternmine: thresholded pattern queries over Spark DataFrames."""

from patternmine.catalog import Catalog
from patternmine.conditions import (
    AllOf,
    AnyOf,
    Band,
    CountAtLeast,
    CustomCondition,
    MaxAtLeast,
    MinAtMost,
    Ratio,
    SumAtLeast,
    band,
    confidence,
    largest,
    smallest,
    support,
    support_fraction,
    total,
)
from patternmine.model import Branch, Param, PatternError, PatternQuery, Var, absent, answer, bind, branch, match, param, pattern, union_of, var
from patternmine.operators.itemsets import frequent_itemsets, maximal_itemsets
from patternmine.operators.mine import explain, mine
from patternmine.operators.relational import top_patterns
from patternmine.operators.shapes import itemset_query, path_query, side_effect_query, web_words_query, weighted_itemset_query
from patternmine.plans.adaptive import Policy, run_adaptive
from patternmine.plans.legality import check_plan
from patternmine.plans.safety import safe_sub_bodies, safety
from patternmine.plans.steps import ScreenPlan, evaluate, make_screen, make_union_screen, plan_from, run_plan, single_step
from patternmine.textform import parse

__all__ = [n for n in dir() if not n.startswith("_")]
