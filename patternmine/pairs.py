"""Pairs of items that share baskets, counted without a row for each pair and basket.

Items get numbers, the most frequent first, and a basket becomes a sorted array.
A pair belongs to its rarer item.  The numbers are cut into blocks of about equal
work; a block gets, of each basket with an item in it, the items up to its end,
and one task counts all pairs of its items, so a count is complete where it is
made and only passing pairs leave the task.  Nothing is left out: an item that is
in every basket has few items before it, a rare one few baskets.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType

from patternmine.sources.scratch import forget, store

#: blocks that a table with enough work has, pairs that make another block worth while, and most pairs of a block
BLOCKS, BLOCK_PAIRS, MOST_PAIRS = 24, 20_000_000, 2_000_000_000
#: numbers that one pass hands to its blocks: so many, or so many times those in the table
PASS_IDS, PASS_TIMES = 150_000_000, 8
#: steps of an octave in which work is measured, and items in a row of the dictionary
STEPS, WORDS = 64, 4096


def count_pairs(rows: DataFrame, least: int, weight: bool = False, block: int | None = None) -> DataFrame:
    """(item_1, item_2, support) with item_1 < item_2 and support >= ``least``.

    ``rows``: basket, item; a basket holds an item once however often it is
    listed.  It is read twice, before this returns.  With ``weight`` there is a column weight
    (integer, one value per basket) and the measure is total_weight, the sum over
    common baskets.  ``block``: most items of a block, on average.
    """
    rows = rows.na.drop()
    kind = rows.schema["item"].dataType
    over = ["basket", "weight"] if weight else ["basket"]
    ranked = store(rows.groupBy("item").agg(F.count(F.lit(1)).alias("__n")).orderBy(F.desc("__n"), "item").select("item", F.monotonically_increasing_id().alias("at")))
    sizes = dict(ranked.groupBy(F.shiftright("at", 33).cast("int").alias("part")).count().collect())
    starts, n = [], 0
    for part in range(max(sizes, default=-1) + 1):
        starts.append(n)
        n += sizes.get(part, 0)
    begin = F.get(F.split(F.lit(",".join(map(str, starts or [0]))), ",").cast("array<bigint>"), F.shiftright("at", 33).cast("int"))
    coded = ranked.select("item", (begin + F.col("at").bitwiseAND(F.lit((1 << 33) - 1))).cast("int").alias("id"))
    packed = store(rows.join(coded, "item").groupBy(*over).agg(F.array_sort(F.collect_set("id")).alias("ids")).filter(F.size("ids") > 1))
    edges, held = _edges(packed, n, block)
    measure = "total_weight" if weight else "support"
    schema = StructType([StructField("item_1", kind), StructField("item_2", kind), StructField(measure, LongType())])
    blocks = len(edges) - 1
    passes = max(1, min(blocks, math.ceil(held * blocks * 0.6 / max(PASS_IDS, PASS_TIMES * held))))
    done, out = 0, None
    for k in range(1, passes + 1):
        upto = blocks * k // passes
        mine = edges[done : upto + 1]
        sent = packed.select("ids", (F.col("weight") if weight else F.lit(0)).cast("long").alias("weight")).mapInArrow(_spread(mine), "block int, first int, ids binary, weight bigint")
        words = coded.filter(F.col("id") < mine[-1]).groupBy(F.floor(F.col("id") / WORDS).cast("int").alias("c")).agg(F.transform(F.array_sort(F.collect_list(F.struct("id", "item"))), lambda x: x["item"]).alias("items"))
        needs = F.split(F.lit(",".join(map(str, mine[1:]))), ",").cast("array<int>")
        dealt = words.select(F.posexplode(needs).alias("block", "end"), (F.col("c") * WORDS).alias("first"), "items").filter(F.col("first") < F.col("end")).drop("end")
        both = sent.unionByName(dealt, allowMissingColumns=True).select(F.col("block").cast(IntegerType()).alias("block"), "first", "ids", "weight", "items")
        found = both.repartitionById(len(mine) - 1, F.col("block")).mapInArrow(_count(mine, least, weight), schema)
        if passes == 1:
            return found
        found = store(found, freed=True)
        out = found if out is None else out.unionByName(found)
        done = upto
    forget(ranked, packed)
    return out


def _edges(packed: DataFrame, n: int, block: int | None) -> tuple[list[int], int]:
    """First numbers of the blocks and the end, and how many numbers all baskets have."""
    step = F.floor(F.log2(F.col("id") + 1) * STEPS).cast("int")
    got = packed.select(F.posexplode("ids").alias("before", "id")).groupBy(step.alias("step")).agg(F.sum("before").alias("pairs"), F.count(F.lit(1)).alias("ids")).orderBy("step").collect()
    work, held = sum(r["pairs"] for r in got), sum(r["ids"] for r in got)
    blocks = max(1, min(BLOCKS, work // BLOCK_PAIRS), math.ceil(work / MOST_PAIRS), math.ceil(n / block) if block else 1)
    edges, seen = [0], 0
    for r in got:
        seen += r["pairs"]
        at = math.ceil(2 ** ((r["step"] + 1) / STEPS)) - 1
        if seen * blocks >= work * len(edges) and edges[-1] < at < n:
            edges.append(at)
    return [*edges, max(n, edges[-1] + 1)], held


def _parts(column):
    """Ends and values of a binary column that holds 32-bit numbers."""
    import numpy as np

    n, at = len(column), column.offset
    ends = np.frombuffer(column.buffers()[1], np.int32)[at : at + n + 1]
    data = column.buffers()[2]
    values = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]].copy().view(np.int32) if data is not None else np.zeros(0, np.int32)
    return (ends - ends[0]) // 4, values


def _spread(edges: list[int]):
    """For each block a basket has an item in: the items of the basket up to the block's end."""

    def spread(batches):
        import numpy as np
        import pyarrow as pa

        schema = pa.schema([("block", pa.int32()), ("first", pa.int32()), ("ids", pa.binary()), ("weight", pa.int64())])

        def batch(rows):
            block, ids, weight = zip(*rows, strict=True)
            return pa.RecordBatch.from_arrays([pa.array(block, pa.int32()), pa.nulls(len(rows), pa.int32()), pa.array(ids, pa.binary()), pa.array(weight, pa.int64())], schema=schema)

        out, size = [], 0
        for b in batches:
            lists = b.column(0)
            ends, flat = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False).astype(np.int32, copy=False)
            weights = b.column(1).to_pylist()
            for i in range(len(lists)):
                ids = flat[ends[i] : ends[i + 1]]
                raw, cuts = ids.tobytes(), np.searchsorted(ids, edges).tolist()
                for k in range(len(edges) - 1):
                    if cuts[k + 1] > cuts[k] and cuts[k + 1] > 1:
                        out.append((k, raw[: 4 * cuts[k + 1]], weights[i]))
                        size += 4 * cuts[k + 1]
                if size > 8_000_000:
                    yield batch(out)
                    out, size = [], 0
        if out:
            yield batch(out)

    return spread


def _count(edges: list[int], least: int, weighted: bool):
    """All pairs of the items of one block, in one task."""

    def count(batches):
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        flats, sizes, weights, names, block = [], [], [], [], None
        for b in batches:
            column = dict(zip(b.schema.names, b.columns, strict=True))
            if b.num_rows:
                block = column["block"][0].as_py()
            words = column["first"].is_valid()
            names += zip(column["first"].filter(words).to_pylist(), (x.values for x in column["items"].filter(words)), strict=True)
            rows = pc.invert(words)
            ends, flat = _parts(column["ids"].filter(rows))
            flats.append(flat)
            sizes.append(np.diff(ends))
            weights.append(column["weight"].filter(rows).to_numpy(zero_copy_only=False).astype(np.int64))
        if not flats or not sum(map(len, flats)):
            return
        low = edges[block]
        flat, size, weight = np.concatenate(flats), np.concatenate(sizes), np.concatenate(weights)
        flats.clear()
        word = pa.concat_arrays([x for _, x in sorted(names, key=lambda x: x[0])])
        begins = np.concatenate([[0], np.cumsum(size, dtype=np.int64)])
        # a sum of floats is exact below 2^53; larger weights go in two halves
        whole = not weighted or int(np.abs(weight).astype(object).sum()) < 1 << 53
        at = np.flatnonzero(flat >= low)
        at = at[np.argsort(flat[at], kind="stable")]
        owner, basket = flat[at], np.searchsorted(begins, at, side="right") - 1
        start = begins[basket]
        cuts = [0, *(np.flatnonzero(np.diff(owner)) + 1).tolist(), len(owner)]
        found, held = [], 0

        def total(index, w, n):
            add = lambda x: np.bincount(index, x.astype(np.float64), n).astype(np.int64)
            return add(w) if whole else (add(w >> 26) << 26) + add(w & ((1 << 26) - 1))

        def batch():
            a, b, m = (np.concatenate(x) for x in zip(*found, strict=True))
            a, b = word.take(pa.array(a)), word.take(pa.array(b))
            first = pc.less(a, b)
            return pa.RecordBatch.from_arrays([pc.if_else(first, a, b), pc.if_else(first, b, a), pa.array(m)], names=["item_1", "item_2", "total_weight" if weighted else "support"])

        for i, j in zip(cuts, cuts[1:], strict=False):
            who = int(owner[i])
            slices = [flat[x:y] for x, y in zip(start[i:j].tolist(), at[i:j].tolist(), strict=True)]
            met = np.concatenate(slices)
            if not len(met):
                continue
            values = None
            if len(met) * 8 < who:
                values, met = np.unique(met, return_inverse=True)
            counts = np.bincount(met)
            if weighted:
                measure = total(met, np.repeat(weight[basket[i:j]], [len(s) for s in slices]), len(counts))
                hit = np.flatnonzero((measure >= least) & (counts > 0))
            else:
                measure, hit = counts, np.flatnonzero(counts >= max(1, least))
            if len(hit):
                other = hit if values is None else values[hit]
                found.append((np.full(len(hit), who, np.int64), other.astype(np.int64), measure[hit].astype(np.int64)))
                held += len(hit)
            if held > 50_000:
                yield batch()
                found, held = [], 0
        if found:
            yield batch()

    return count


def pair_shape(q, catalog, known=()):
    """(relation, weights or None, parameter of the smaller item, of the larger) of a query that ``count_pairs`` answers, else None.

    That is two atoms of one relation marked ``counted`` over one basket, an
    order between their items, perhaps an integer weight keyed by the basket.
    """
    from patternmine.conditions import Band, CountAtLeast, SumAtLeast
    from patternmine.model import Compare, Match, Param, Var

    if len(q.branches) != 1 or q.answers:
        return None
    atoms = [a for a in q.body.atoms if getattr(a, "predicate", None) not in known]
    orders = [a for a in atoms if isinstance(a, Compare)]
    matches = [a for a in atoms if isinstance(a, Match) and len(a.terms) == 2 and isinstance(a.terms[0], Var)]
    if len(orders) != 1 or len(orders) + len(matches) != len(atoms) or len({a.terms[0] for a in matches}) != 1:
        return None
    items = [a for a in matches if isinstance(a.terms[1], Param)]
    weights = [a for a in matches if a not in items]
    c, head = orders[0], tuple(q.body.head)
    if len(items) != 2 or len({a.predicate for a in items}) != 1 or not catalog[items[0].predicate].counted:
        return None
    if c.op not in ("<", ">") or {c.left, c.right} != {a.terms[1] for a in items}:
        return None
    small, large = (c.left, c.right) if c.op == "<" else (c.right, c.left)
    basket = items[0].terms[0]
    if not weights:
        return (catalog[items[0].predicate], None, small, large) if head == (basket,) and isinstance(q.condition, CountAtLeast | Band) else None
    relation = catalog[weights[0].predicate]
    fits = len(weights) == 1 and isinstance(q.condition, SumAtLeast) and set(head) == {basket, q.condition.of} and weights[0].terms[1] == q.condition.of
    kind = dict(relation.df.dtypes)[relation.columns[1]] if fits else ""
    return (catalog[items[0].predicate], relation, small, large) if fits and relation.key == relation.columns[:1] and kind in ("tinyint", "smallint", "int", "bigint") else None


def pairs_of_query(q, rows: DataFrame, small, large) -> DataFrame:
    """Passing assignments of a query of that shape from its (basket, item[, weight]) rows, a stored table that goes."""
    c = q.condition
    least = math.ceil(getattr(c, "at_least", getattr(c, "low", 0)))
    out = count_pairs(rows, least, "weight" in rows.columns)
    forget(rows)
    named = {small.column: F.col("item_1"), large.column: F.col("item_2")}
    return out.select(*[named[p.column].alias(p.column) for p in q.params], *c.measures()).filter(c.predicate())
