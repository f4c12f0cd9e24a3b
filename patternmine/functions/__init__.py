"""Column functions: word splitting, combinations, ratios."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def words(text: Column, least: int = 4) -> Column:
    """Distinct lower-case letter words of at least ``least`` characters, as an array."""
    parts = F.split(F.lower(text), r"[^\p{L}]+")
    return F.array_distinct(F.filter(parts, lambda w: F.length(w) >= least))


def pairs_of(items: Column) -> Column:
    """All ordered pairs of a sorted, distinct array as structs; stays in the JVM."""
    ordered = F.array_sort(F.array_distinct(items))
    return F.flatten(
        F.transform(ordered, lambda x, i: F.transform(F.slice(ordered, i + F.lit(2), F.greatest(F.size(ordered) - i - F.lit(1), F.lit(0))), lambda y: F.struct(x.alias("item_1"), y.alias("item_2"))))
    )


def prop(column: Column, field: str, kind: str = "long") -> Column:
    """One field of a JSON string column."""
    return F.get_json_object(column, f"$.{field}").cast(kind)


def cents(column: Column) -> Column:
    """A double as decimal(18,2): sums no longer depend on their order."""
    return column.cast("decimal(18,2)")


def session_window(ts: Column, gap: str = "30 minutes") -> Column:
    return F.session_window(ts, gap)
