"""Connected components of a graph given as edges, by repeated contraction.

Each node points to its least neighbour, pointers are shortened to roots, edges
are rewritten to roots; what is left is contracted again.  Every table is
written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.llm.util import cut, cut_counting, release


def replace(df: DataFrame, column: str, to: DataFrame) -> DataFrame:
    """``column`` replaced by its ``root`` where ``to`` (node, root) has one.

    Both sides come from stored tables, so a value that most rows share is
    split at run time (skewed join).
    """
    table = to.select(F.col("node").alias(column), F.col("root").alias("__to"))
    return df.join(table, column, "left").withColumn(column, F.coalesce("__to", column)).select(*df.columns)


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` (a, b) that is not its own root, the least node reachable."""
    spark = edges.sparkSession
    edges, _ = _ordered(edges)
    roots = None
    while True:
        # the larger end keeps its least neighbour; the smaller ends stay roots for now
        parents = cut(edges.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("root")))
        moved = True
        while moved:
            jumped, moved = cut_counting(replace(parents.withColumn("was", F.col("root")), "root", parents), F.col("root") < F.col("was"))
            parents = jumped.select("node", "root")
        roots = parents if roots is None else cut(replace(roots, "root", parents).unionByName(parents.join(roots.select("node"), "node", "left_anti")))
        edges, left = _ordered(replace(replace(edges, "a", parents), "b", parents))
        release(spark)
        if not left:
            return roots


def _ordered(edges: DataFrame) -> tuple[DataFrame, int]:
    """Distinct edges with the least end first, loops gone, and how many they are."""
    rows = edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a < b").distinct()
    return cut_counting(rows, F.lit(True))
