"""Level-wise frequent itemsets: the special case of sequential screens where a set
is a candidate only if all its subsets one item smaller survived."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.pairs import count_pairs
from patternmine.plans.steps import materialize
from patternmine.sources.scratch import forget, store


def item_columns(k: int) -> list[str]:
    return [f"item_{i}" for i in range(1, k + 1)]


def level_one(baskets: DataFrame, at_least: int) -> DataFrame:
    return baskets.groupBy(F.col("item").alias("item_1")).agg(F.count(F.lit(1)).alias("support")).filter(F.col("support") >= at_least)


def shrink(baskets: DataFrame, items: DataFrame) -> DataFrame:
    """Baskets without rare items (left-semi: broadcast or shuffled as sizes turn out)."""
    return baskets.join(items.select(F.col("item_1").alias("item")), "item", "left_semi")


def candidates(previous: DataFrame, k: int) -> DataFrame:
    """Sets of ``k`` items from survivors that share all but their last item; every
    other subset of size k - 1 must have survived too."""
    old = item_columns(k - 1)
    left = previous.select(*old)
    right = previous.select(*[F.col(c) for c in old[:-1]], F.col(old[-1]).alias(f"item_{k}"))
    made = left.join(right, old[:-1]) if k > 2 else left.join(right, F.col("item_1") < F.col("item_2"))
    made = made.filter(F.col(f"item_{k - 1}") < F.col(f"item_{k}"))
    new = item_columns(k)
    for gone in range(k - 2):
        rest = [c for i, c in enumerate(new) if i != gone]
        made = made.join(previous.select(*[F.col(a).alias(b) for a, b in zip(old, rest, strict=True)]), rest, "left_semi")
    return made.select(*new)


def occurrences(baskets: DataFrame, earlier: DataFrame | None, cands: DataFrame | None, k: int) -> DataFrame:
    """(basket, set) rows at level ``k``: extend the level below by one larger item."""
    if earlier is None:
        return baskets.select("basket", F.col("item").alias("item_1"))
    nxt = baskets.select("basket", F.col("item").alias(f"item_{k}"))
    out = earlier.join(nxt, "basket").filter(F.col(f"item_{k - 1}") < F.col(f"item_{k}"))
    return out if cands is None else out.join(cands, item_columns(k), "left_semi")


def frequent_itemsets(baskets: DataFrame, at_least: int, max_k: int | None = None, mode: str = "checkpoint") -> dict[int, DataFrame]:
    """Level -> (item_1..item_k, support), up to the last level that is not empty, or to ``max_k``.

    ``baskets`` has columns basket, item and is a set.  Each level is kept by
    ``mode`` ("checkpoint" cuts the lineage, which else multiplies at each level; "cache" suits few levels)
    because the next one reads it several times.
    """
    levels: dict[int, DataFrame] = {}
    one = materialize(level_one(baskets, at_least), mode)
    if one.isEmpty():
        return {1: one}
    levels[1] = one
    kept = materialize(shrink(baskets, one), mode)
    occ = occurrences(kept, None, None, 1)
    for k in count(2) if max_k is None else range(2, max_k + 1):
        # at level 2 a candidate is any two survivors, which the shrunk baskets give already
        cands = materialize(candidates(levels[k - 1], k), mode) if k > 2 else None
        occ = occurrences(kept, occ, cands, k)
        level = materialize(occ.groupBy(*item_columns(k)).agg(F.count(F.lit(1)).alias("support")).filter(F.col("support") >= at_least), mode)
        if level.isEmpty():
            break
        levels[k] = level
        occ = materialize(occ.join(level.select(*item_columns(k)), item_columns(k), "left_semi"), mode)
    return levels


def maximal_itemsets(baskets: DataFrame, at_least: int, max_k: int | None = None, mode: str = "checkpoint") -> DataFrame:
    """Frequent sets (with ``max_k``, of so many items at most) contained in no larger one: (size, items array, support)."""
    levels = frequent_itemsets(baskets, at_least, max_k, mode)
    out = None
    for k, level in levels.items():
        kept = level
        if k + 1 in levels:
            above = levels[k + 1]
            new = item_columns(k + 1)
            inside = None
            for gone in new:
                rest = [c for c in new if c != gone]
                part = above.select(*[F.col(c).alias(f"item_{i}") for i, c in enumerate(rest, 1)])
                inside = part if inside is None else inside.union(part)
            kept = level.join(inside.distinct(), item_columns(k), "left_anti")
        shaped = kept.select(F.lit(k).alias("size"), F.array(*[F.col(c).cast("string") for c in item_columns(k)]).alias("items"), "support")
        out = shaped if out is None else out.unionByName(shaped)
    return out


def blocked_pairs(baskets: DataFrame, at_least: int, block: int = 1024) -> DataFrame:
    """Frequent pairs where baskets may be huge: the frequent items are cut into blocks of ``block`` on average.

    A task has the pairs of one block's items, so a giant basket is spread over many tasks.
    """
    kept = store(baskets)
    out = count_pairs(shrink(kept, level_one(kept, at_least)), at_least, block=block)
    forget(kept)
    return out
