"""Named relations with positional columns and set semantics."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternmine.model import Branch, PatternError


@dataclass(frozen=True)
class Relation:
    name: str
    df: DataFrame = field(compare=False)
    columns: tuple[str, ...]
    key: tuple[str, ...] | None = None
    rows: int | None = None
    #: pairs of its items are counted by blocks (``pairs``), for large baskets
    counted: bool = False
    #: the body of a view, so that a negation can ask it for the rows at hand only
    body: Branch | None = field(default=None, compare=False)


class Catalog:
    """What the atoms of a query refer to.

    Relations are sets: unless a key is declared, duplicates are removed on
    registration.  Rows with NULL in any column are absent (``nulls`` says how
    many there were).  Sizes given as ``rows`` steer the join order only.
    """

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.relations: dict[str, Relation] = {}

    def register(self, name: str, df: DataFrame, columns=None, key=None, rows: int | None = None, counted: bool = False) -> Relation:
        columns = tuple(columns or df.columns)
        missing = [c for c in columns if c not in df.columns]
        if missing:
            raise PatternError(f"{name}: no column {', '.join(missing)}")
        for f in df.select(*columns).schema:
            if f.dataType.typeName() in ("array", "map"):
                raise PatternError(f"{name}.{f.name}: {f.dataType.typeName()} columns must be flattened first")
        kept = df.select(*columns).na.drop()
        if key is None:
            kept = kept.distinct()
        relation = Relation(name, kept, columns, tuple(key) if key else None, rows, counted)
        self.relations[name] = relation
        return relation

    def from_table(self, name: str, columns=None, key=None) -> Relation:
        return self.register(name, self.spark.table(name), columns, key)

    def define_view(self, name: str, body: Branch) -> Relation:
        """An auxiliary predicate defined by a conjunctive body over other predicates."""
        from patternmine.compile import body_to_df
        from patternmine.plans.safety import require_safe

        require_safe(body)
        if body.params:
            raise PatternError("a view has no parameters")
        out, unique = body_to_df(body, self)
        out = out.select(*[h.column for h in body.head])
        relation = Relation(name, out if unique else out.distinct(), tuple(h.column for h in body.head), body=body)
        self.relations[name] = relation
        return relation

    def plus(self, name: str, df: DataFrame, key) -> Catalog:
        """A catalog with one more relation, a small one that joins begin with; this one stays as it is."""
        out = Catalog(self.spark)
        out.relations = dict(self.relations)
        out.register(name, df, key, key=key, rows=0)
        return out

    def nulls(self, name: str, df: DataFrame) -> int:
        """How many rows registration leaves out."""
        columns = self[name].columns
        gone = F.greatest(*[F.col(c).isNull() for c in columns]) if len(columns) > 1 else F.col(columns[0]).isNull()
        return df.filter(gone).count()

    def __getitem__(self, name: str) -> Relation:
        if name not in self.relations:
            raise PatternError(f"unknown predicate {name}")
        return self.relations[name]

    def __contains__(self, name: str) -> bool:
        return name in self.relations
