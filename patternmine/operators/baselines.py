"""What the screening methods are compared with."""

from __future__ import annotations

from dataclasses import replace

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.catalog import Catalog
from patternmine.compile import answers_to_df, evaluate_body
from patternmine.model import Match, PatternQuery
from patternmine.pairs import count_pairs
from patternmine.plans.safety import by_params
from patternmine.sources.scratch import forget, store


#: items of baskets for which one tree of the public miner is made
FP_PART = 100_000


def plain_pairs(baskets: DataFrame, at_least: int) -> DataFrame:
    """All pairs of all items, then the threshold: nothing is dropped early."""
    kept = store(baskets)
    out = count_pairs(kept, at_least)
    forget(kept)
    return out


def prefiltered_pairs(baskets: DataFrame, at_least: int) -> DataFrame:
    """The same with rare items taken out by hand first."""
    kept = store(baskets)
    often = kept.groupBy("item").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= at_least)
    out = count_pairs(kept.join(often, "item", "left_semi"), at_least)
    forget(kept)
    return out


def try_each(q: PatternQuery, catalog: Catalog) -> DataFrame:
    """Generate and test: the whole body for each of the assignments, however many there are.

    Assignments are those for which the loosest safe sub-body answers at all.
    They are a stored table and are tested side by side, in one job.
    """
    loosest = by_params(q.body, proper=False)[frozenset(q.params)][0]
    rows, _ = answers_to_df(q.params, (loosest,), catalog, allow_cross=True)
    tried = Match("__tried", q.params)
    found = store(rows.select(*[p.column for p in q.params]).distinct())
    one = replace(q, branches=tuple(b.plus([tried]) for b in q.branches))
    return evaluate_body(one, catalog, {tried.predicate: found}).select(*[p.column for p in q.params])


def fp_itemsets(baskets: DataFrame, at_least: int, k: int = 2) -> DataFrame:
    """An independent public miner over basket arrays: frequent sets of ``k`` items."""
    arrays = store(baskets.groupBy("basket").agg(F.collect_set("item").alias("items")))
    n, held = arrays.agg(F.count(F.lit(1)), F.sum(F.size("items"))).first()
    if not n:
        return arrays.select(F.array_sort("items").alias("items"), F.lit(0).cast("long").alias("support"))
    # the miner takes a fraction and rounds up: aim between two integers
    # a tree per part is in memory: parts by the items in all baskets, however few files hold them
    parts = max(arrays.rdd.getNumPartitions(), -(-held // FP_PART))
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (at_least - 0.5) / n), numPartitions=parts).fit(arrays)
    return model.freqItemsets.filter(F.size("items") == k).select(F.array_sort("items").alias("items"), F.col("freq").alias("support"))
