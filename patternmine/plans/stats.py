"""Statistics that screening decisions rest on: bounded size, one job each."""

from __future__ import annotations

import bisect
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.catalog import Catalog
from patternmine.model import Lit, Match, Param, PatternQuery


@dataclass(frozen=True)
class Histogram:
    """Group sizes of one column (set): values and rows per size, small sizes exact.

    Sizes up to ``exact`` have a bucket of their own; larger ones share buckets
    of powers of two, so the histogram stays small however large the table is.
    """

    sizes: tuple[int, ...]
    values: tuple[int, ...]
    rows: tuple[int, ...]

    @property
    def total_values(self) -> int:
        return sum(self.values)

    @property
    def total_rows(self) -> int:
        return sum(self.rows)

    def at_least(self, c: int) -> tuple[int, int]:
        """(values, rows) in groups of at least ``c`` rows."""
        i = bisect.bisect_left(self.sizes, c)
        return sum(self.values[i:]), sum(self.rows[i:])

    @property
    def pairs(self) -> int:
        """Rows of a self-join on this column, each unordered pair once (mean size per bucket)."""
        return round(sum(r * (r / v - 1) / 2 for v, r in zip(self.values, self.rows, strict=True)))


def histogram(df: DataFrame, columns: list[str], exact: int = 1024) -> Histogram:
    size = F.when(F.col("n") <= exact, F.col("n")).otherwise(F.pow(F.lit(2.0), F.floor(F.log2("n"))).cast("long"))
    rows = df.groupBy(*columns).agg(F.count(F.lit(1)).alias("n")).groupBy(size.alias("size")).agg(F.count(F.lit(1)).alias("v"), F.sum("n").alias("r")).collect()
    rows.sort(key=lambda x: x["size"])
    return Histogram(*(tuple(x[k] for x in rows) for k in ("size", "v", "r")))


@dataclass
class Profile:
    """Rows, distinct values and group-size histograms of the relations of a query."""

    rows: dict[str, int] = field(default_factory=dict)
    ndv: dict[tuple[str, str], int] = field(default_factory=dict)
    groups: dict[tuple[str, str], Histogram] = field(default_factory=dict)


def profile(q: PatternQuery, catalog: Catalog, histograms: bool = True) -> Profile:
    """One aggregate per relation, and a histogram per column that holds a parameter.

    Distinct counts are exact for the histogrammed columns and approximate (only
    for costs, never for results) elsewhere.
    """
    out = Profile()
    for b in q.branches:
        for a in b.atoms:
            if not hasattr(a, "predicate"):
                continue
            relation = catalog[a.predicate]
            if a.predicate not in out.rows:
                got = relation.df.agg(F.count(F.lit(1)), *[F.approx_count_distinct(c) for c in relation.columns]).first()
                out.rows[a.predicate] = got[0]
                out.ndv |= {(a.predicate, c): max(1, n) for c, n in zip(relation.columns, got[1:], strict=True)}
            for t, c in zip(a.terms, relation.columns, strict=True):
                if histograms and isinstance(a, Match) and isinstance(t, Param) and (a.predicate, c) not in out.groups:
                    h = out.groups[a.predicate, c] = histogram(relation.df, [c])
                    out.ndv[a.predicate, c] = max(1, h.total_values)
    return out


def positions(a: Match, columns) -> list[tuple]:
    return [(t, c) for t, c in zip(a.terms, columns, strict=True) if not isinstance(t, Lit)]
