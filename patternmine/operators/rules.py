"""Association rules between items, and from sets to one item: support, confidence, interest.

Ratios are compared as products of integers, so no float decides a result.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def rule_counts(baskets: DataFrame, at_least: int) -> DataFrame:
    """Both directions of every pair with enough common baskets, and the counts a rule needs."""
    items = baskets.groupBy("item").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= at_least)
    kept = baskets.join(items.select("item"), "item", "left_semi")
    pairs = (
        kept.select("basket", F.col("item").alias("antecedent"))
        .join(kept.select("basket", F.col("item").alias("consequent")), "basket")
        .filter(F.col("antecedent") != F.col("consequent"))
        .groupBy("antecedent", "consequent")
        .agg(F.count(F.lit(1)).alias("support_both"))
        .filter(F.col("support_both") >= at_least)
    )
    first = items.select(F.col("item").alias("antecedent"), F.col("n").alias("support_first"))
    second = items.select(F.col("item").alias("consequent"), F.col("n").alias("support_second"))
    return pairs.join(first, "antecedent").join(second, "consequent")


def confident(counts: DataFrame, theta) -> DataFrame:
    """Confidence (common baskets over those of the antecedent) at least ``theta``."""
    t = Fraction(theta)
    return counts.filter(F.col("support_both") * t.denominator >= F.col("support_first") * t.numerator)


def interesting(counts: DataFrame, n_baskets: DataFrame, high, low) -> DataFrame:
    """Confidence well above or below the consequent's rate among all baskets.

    ``n_baskets`` has one row and one column ``n_baskets``; lift >= high or <= low.
    """
    hi, lo = Fraction(high), Fraction(low)
    joined = counts.crossJoin(F.broadcast(n_baskets))  # one row by construction
    both = F.col("support_both").cast("decimal(38,0)") * F.col("n_baskets")
    base = F.col("support_first").cast("decimal(38,0)") * F.col("support_second")
    return joined.filter((both * hi.denominator >= base * hi.numerator) | (both * lo.denominator <= base * lo.numerator))


def basket_count(baskets: DataFrame) -> DataFrame:
    return baskets.agg(F.count_distinct("basket").alias("n_baskets"))


def with_ratios(counts: DataFrame) -> DataFrame:
    """confidence, lift and leverage as doubles, for reports (needs ``n_baskets``)."""
    rate = F.col("support_second") / F.col("n_baskets")
    conf = F.col("support_both") / F.col("support_first")
    return counts.withColumn("confidence", conf).withColumn("lift", conf / rate).withColumn("leverage", conf - rate)


def set_rules(levels: dict[int, DataFrame], theta) -> DataFrame:
    """Rules with one item on the right and all others of a frequent set on the left.

    ``levels`` are those of ``frequent_itemsets``: every set one item smaller is
    frequent too, so its support is found by a join.  Result: size, antecedent
    (items in order, joined by commas), consequent, support_both, support_first,
    support_second; confidence support_both / support_first is at least ``theta``.
    """
    single = levels[1].select(F.col("item_1").cast("string").alias("consequent"), F.col("support").alias("support_second"))
    out = None
    for k in sorted(levels)[1:]:
        names = [f"item_{i}" for i in range(1, k + 1)]
        for right in names:
            left = [c for c in names if c != right]
            below = levels[k - 1].select(*[F.col(f"item_{i}").alias(c) for i, c in enumerate(left, 1)], F.col("support").alias("support_first"))
            met = levels[k].withColumnRenamed("support", "support_both").join(below, left)
            part = met.select(F.lit(k).alias("size"), F.concat_ws(",", *[F.col(c).cast("string") for c in left]).alias("antecedent"), F.col(right).cast("string").alias("consequent"), "support_both", "support_first")
            out = part if out is None else out.unionByName(part)
    if out is None:
        out = single.select(F.lit(0).alias("size"), F.lit("").alias("antecedent"), "consequent", F.lit(0).cast("long").alias("support_both"), F.lit(0).cast("long").alias("support_first")).limit(0)
    return confident(out.join(single, "consequent"), theta).select("size", "antecedent", "consequent", "support_both", "support_first", "support_second")
