"""Document fingerprints: 128-bit SimHash, with DataFrame functions only.

Terms are runs of two words (lower case; a shorter text is one term).  Each
occurrence votes with its hash on the sign of every bit, so a term weighs as
often as it occurs.  Votes are counted in two 32-bit lanes of each sum.

Similar fingerprints are found with permuted block tables: cut into radius + k
blocks, a fingerprint within the radius of another agrees with it on k blocks at
least, so there is a table for each choice of k blocks, with those in front, and
only equal fronts are compared; a pair is made once, in the table of the first k
blocks in which it agrees.  More blocks in front mean more tables and fewer
comparisons; ``k`` is the one of least cost for the numbers at hand, and the
result is exact for each.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations
from math import comb

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from patternmine.llm.util import cut, join_hot, words_of

TERM_WORDS = 2
BITS = 128
#: of texts whose five-word shingles have a Jaccard of 0.8 or more, 0.87 are within this (README)
RADIUS = 12
#: cost of a row of a block table, in comparisons
ROW_COST = 5
_LANES = 0x0000000100000001
#: rows that one ordered bucket has on average, and most buckets (their heads are broadcast)
BUCKET_ROWS = 512
MOST_BUCKETS = 1 << 20
MOST_KNOTS = 4_096


def word_hashes(text: Column) -> Column:
    return F.transform(words_of(text, lower=True), lambda w: F.xxhash64(w))


def term_hashes(hashes: str, side: int) -> Column:
    """Array of (side, h1, h2), one entry per term occurrence, from a column of word hashes.

    The column must be made by an earlier projection: inside a lambda an
    expression would be evaluated for each element.
    """
    w = F.col(hashes)
    n = F.size(w)

    def term(i):
        parts = [F.get(w, i + F.lit(k)) for k in range(TERM_WORDS)]
        return F.struct(F.lit(side).alias("side"), F.xxhash64(*parts).alias("h1"), F.xxhash64(F.lit(9), *parts).alias("h2"))

    found = F.transform(F.sequence(F.lit(0), F.greatest(n - F.lit(TERM_WORDS), F.lit(0))), term)
    return F.when(n > 0, found).otherwise(F.filter(found, lambda x: F.lit(False)))


def votes() -> list[Column]:
    """Sums of ones, bit k in the low lane and bit k + 32 in the high lane, and the number of votes."""
    sums = [F.sum(F.shiftrightunsigned(h, k).bitwiseAND(F.lit(_LANES))).alias(f"{h}_{k}") for h in ("h1", "h2") for k in range(32)]
    return [*sums, F.count("h1").alias("__n")]


def parts() -> list[Column]:
    """Four 32-bit words of the fingerprint: a bit is set when more than half of the votes say so."""
    out = []
    for h in ("h1", "h2"):
        for high in (False, True):
            lane = lambda k, h=h, high=high: F.shiftrightunsigned(f"{h}_{k}", 32) if high else F.col(f"{h}_{k}").bitwiseAND(F.lit(0xFFFFFFFF))
            bits = [F.when(lane(k) * 2 > F.col("__n"), F.lit(1 << k)).otherwise(F.lit(0)) for k in range(32)]
            out.append(reduce(lambda a, b: a + b, bits).cast("long"))
    return out


def likeness(a: list[Column], b: list[Column]) -> Column:
    """Share of equal bits."""
    differ = reduce(lambda x, y: x + y, [F.bit_count(x.bitwiseXOR(y)) for x, y in zip(a, b, strict=True)])
    return F.lit(1.0) - differ / F.lit(float(BITS))


def as_hex(words: list[Column]) -> Column:
    return F.lower(F.concat(*[F.lpad(F.hex(w), 8, "0") for w in words]))


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, p0..p3) per document; null text counts as empty, whose fingerprint is zero.

    A document is a pair of doc_id and text: rows that repeat both give one row,
    rows of one doc_id with different texts one each.
    """
    rows = docs.select("doc_id", F.xxhash64("text").alias("__rk"), word_hashes(F.col("text")).alias("__w")).select("doc_id", "__rk", F.explode_outer(term_hashes("__w", 0)).alias("t"))
    counted = rows.select("doc_id", "__rk", "t.h1", "t.h2").groupBy("doc_id", "__rk").agg(*votes())
    return counted.select("doc_id", *[F.coalesce(p, F.lit(0)).alias(f"p{i}") for i, p in enumerate(parts())])


def _edges(blocks: int) -> list[int]:
    return [i * BITS // blocks for i in range(blocks + 1)]


def _block(low: int, high: int, words: list[Column]) -> Column:
    """Bits ``low`` to ``high`` (32 at most) of four 32-bit words as a number."""
    first, last = low // 32, (high - 1) // 32
    whole = words[first] if first == last else words[first] + F.call_function("shiftleft", words[last], F.lit(32))
    return F.shiftrightunsigned(whole, low - 32 * first).bitwiseAND(F.lit((1 << (high - low)) - 1))


def blocks_in_front(radius: int, asked: int, stored: int) -> int:
    """The number of blocks of least cost: rows of all tables against pairs that share a front by chance."""
    def cost(k: int) -> float:
        tables, width = comb(radius + k, k), _edges(radius + k)[1] * k
        return tables * (ROW_COST * stored + asked * stored / 2.0**width)

    fit = [k for k in range(1, 5) if radius + k >= 4 and k * (BITS // (radius + k) + 1) <= 62]
    if not fit or radius >= BITS // 2:
        raise ValueError("no block tables for this radius")
    return min(fit, key=cost)


def near_fingerprints(queries: DataFrame, every: DataFrame, radius: int = RADIUS, front: int | None = None) -> DataFrame:
    """All pairs of distinct fingerprints (q0..q3, p0..p3, distance) with distance <= radius.

    ``front`` fixes the number of blocks in front; without it the cheapest is taken.
    """
    names = [f"p{i}" for i in range(4)]
    asked, stored = cut(queries.select(*names).distinct()), cut(every.select(*names).distinct())
    k = front or blocks_in_front(radius, asked.count(), stored.count())
    edges = _edges(radius + k)
    blocks = F.array(*[_block(a, b, [F.col(n) for n in names]) for a, b in zip(edges, edges[1:], strict=False)])
    chosen = ";".join(",".join(map(str, c)) for c in combinations(range(radius + k), k))
    tables = F.transform(F.split(F.lit(chosen), ";"), lambda x: F.split(x, ",").cast("array<int>"))
    width = BITS // (radius + k) + 1
    together = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda acc, i: acc * F.lit(1 << width) + F.get("__blocks", i))

    def rows(df, to):
        fronts = F.posexplode(F.transform(tables, lambda c: F.struct(together(c).alias("front"), F.array_max(c).alias("last")))).alias("table", "at")
        rows = df.select(*names, blocks.alias("__blocks")).select(fronts, *[F.col(n).alias(to + n[1]) for n in names])
        return rows.select(F.col("table").alias(f"{to}_table"), F.col("at.front").alias(f"{to}_front"), F.col("at.last").alias(f"{to}_last"), *[f"{to}{i}" for i in range(4)])

    other = [F.col(f"q{i}").bitwiseXOR(F.col(f"p{i}")) for i in range(4)]
    differ = reduce(lambda x, y: x + y, [F.bit_count(x) for x in other])
    # a pair is made in one table only: that of the first k blocks in which both agree
    equal = [F.when(_block(a, b, other) == 0, F.lit(1 << i)).otherwise(F.lit(0)) for i, (a, b) in enumerate(zip(edges, edges[1:], strict=False))]
    up_to = F.call_function("shiftleft", F.lit(2).cast("long"), F.col("q_last")) - F.lit(1)
    here = F.bit_count(reduce(lambda x, y: x + y, equal).cast("long").bitwiseAND(up_to)) == k
    # Spark sizes exploded rows by the table they come from, so it would broadcast one many times its limit
    met = rows(asked, "q").hint("merge").join(rows(stored, "p"), (F.col("q_table") == F.col("p_table")) & (F.col("q_front") == F.col("p_front")) & (differ <= radius) & here)
    return met.select(*[f"q{i}" for i in range(4)], *names, differ.alias("distance"))


def near_counts(prints: DataFrame, radius: int = RADIUS, every: int = 20) -> DataFrame:
    """(doc_id, near_docs) for ids divisible by ``every``: other documents within ``radius``."""
    names = [f"p{i}" for i in range(4)]
    asked = prints.filter(F.pmod(F.col("doc_id"), F.lit(every)) == 0)
    groups = prints.groupBy(*names).agg(F.count(F.lit(1)).alias("n"))
    weights = asked.groupBy(*names).agg(F.count(F.lit(1)).alias("__w"))
    hits = near_fingerprints(asked, prints, radius).join(groups, names)
    sums = hits.groupBy(*[F.col(f"q{i}").alias(f"p{i}") for i in range(4)]).agg(F.sum("n").alias("n")).join(weights, names)
    return join_hot(asked.select("doc_id", *names), sums, names, "__w").select("doc_id", (F.col("n") - 1).alias("near_docs"))


def _order(ids: DataFrame) -> Column:
    """A monotone map of doc_id to about equal buckets, as an expression.

    Quantiles (at most 4,096, found by one aggregate) cut the ids into segments;
    between two of them the map is linear.
    """
    n = ids.count()
    buckets = max(1, min(MOST_BUCKETS, n // BUCKET_ROWS))
    segments = min(buckets, MOST_KNOTS)
    got = ids.agg(F.min("doc_id"), F.max("doc_id"), F.percentile_approx("doc_id", [i / segments for i in range(1, segments)] or [0.5], 100_000)).first()
    if got[0] is None:
        return F.lit(-1).cast("long")
    low, high = got[0], got[1] + 1
    knots = [low, *sorted({k for k in got[2] if low < k < high}), high]
    last = len(knots) - 2
    sub = -(-buckets // (last + 1))
    table = F.split(F.lit(",".join(map(str, knots))), ",").cast("array<bigint>")
    steps = F.split(F.lit(",".join(str(1 << b) for b in range(max(1, last.bit_length()) - 1, -1, -1))), ",").cast("array<int>")
    # binary search: a step is taken where it does not pass the id
    ahead = lambda at, step: (at + step <= F.lit(last)) & (F.get(table, F.least(at + step, F.lit(last))) <= F.col("doc_id"))
    search = F.aggregate(steps, F.lit(0), lambda at, step: F.when(ahead(at, step), at + step).otherwise(at))
    between = lambda i: (F.col("doc_id") - F.get(table, i)) / (F.get(table, i + 1) - F.get(table, i)).cast("double")
    bucket = F.aggregate(F.array(search), F.lit(0).cast("long"), lambda _, i: i.cast("long") * F.lit(sub) + F.least(F.floor(between(i) * sub).cast("long"), F.lit(sub - 1).cast("long")))
    return F.when(F.col("doc_id").isNull(), F.lit(-1).cast("long")).otherwise(bucket)


def with_next(docs: DataFrame) -> DataFrame:
    """(bucket, rn, ghost, doc_id, text, next_text): each text with that of the next doc_id.

    Documents are dealt to buckets in doc_id order; the first document of a
    bucket also goes, as a ghost, to the bucket before it (that of the least id
    to the last bucket), so a window per bucket sees every neighbour.  Rows of
    equal doc_id follow each other in text order; rows without doc_id have no next.
    """
    base = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    bucket = _order(base.select("doc_id"))
    heads = base.select("doc_id", bucket.alias("bucket")).filter("doc_id IS NOT NULL").groupBy("bucket").agg(F.min("doc_id").alias("doc_id"))
    around = Window.orderBy("bucket")
    last = F.max("bucket").over(Window.partitionBy())
    heads = heads.select("doc_id", F.coalesce(F.lag("bucket").over(around), last).alias("before"))
    placed = base.join(F.broadcast(heads), "doc_id", "left").withColumn("bucket", bucket)
    spots = F.when(F.col("before").isNull(), F.array(F.struct(F.col("bucket"), F.lit(0).alias("ghost")))).otherwise(
        F.array(F.struct(F.col("bucket"), F.lit(0).alias("ghost")), F.struct(F.col("before").alias("bucket"), F.lit(1).alias("ghost")))
    )
    dealt = placed.select("doc_id", "text", F.explode(spots).alias("s")).select("s.bucket", "s.ghost", "doc_id", "text")
    w = Window.partitionBy("bucket").orderBy("ghost", "doc_id", "text")
    return dealt.select("bucket", F.row_number().over(w).alias("rn"), "ghost", "doc_id", "text", F.when(F.col("doc_id").isNotNull(), F.lead("text").over(w)).alias("next_text"))


def edited(text: Column, next_text: Column) -> Column:
    """The last half (rounded down) of the code points replaced by the first as many of the next text."""
    half = (F.char_length(text) / 2).cast("int")
    return F.concat(F.left(text, F.char_length(text) - half), F.left(F.coalesce(next_text, F.lit("")), half))


def compare_with_edits(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, p0..p3)."""
    rows = with_next(docs).withColumn("edited", F.when(F.col("ghost") == 0, edited(F.col("text"), F.col("next_text"))))
    key = ["bucket", "rn", "ghost", "doc_id", "n_chars", "edited_sha256"]
    rows = rows.withColumn("edited", F.coalesce("edited", F.lit("")))
    rows = rows.select(
        "bucket", "rn", "ghost", "doc_id", F.char_length("text").cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"),
        word_hashes(F.col("text")).alias("__mine"), word_hashes(F.col("edited")).alias("__other"),
    )
    rows = rows.select(*key, F.explode_outer(F.concat(term_hashes("__mine", 0), term_hashes("__other", 1))).alias("t"))
    # the exchange by bucket serves the window and all groupings below
    counted = rows.select(*key, "t.side", "t.h1", "t.h2").groupBy(*key, "side").agg(*votes())
    found = counted.select(*key, "side", *[p.alias(f"w{i}") for i, p in enumerate(parts())])
    pick = lambda i, side: F.coalesce(F.max(F.when(F.col("side") == side, F.col(f"w{i}"))), F.lit(0).cast("long"))
    both = found.groupBy(*key).agg(*[pick(i, 0).alias(f"p{i}") for i in range(4)], *[pick(i, 1).alias(f"e{i}") for i in range(4)])
    w = Window.partitionBy("bucket").orderBy("rn")
    mine, other = [F.col(f"p{i}") for i in range(4)], [F.col(f"e{i}") for i in range(4)]
    with_neighbour = both.select("*", *[F.when(F.col("doc_id").isNotNull(), F.lead(f"p{i}").over(w)).alias(f"n{i}") for i in range(4)]).filter("ghost = 0")
    after = [F.col(f"n{i}") for i in range(4)]
    return with_neighbour.select(
        "doc_id", "n_chars", "edited_sha256", as_hex(mine).alias("fingerprint"), as_hex(other).alias("edited_fingerprint"),
        likeness(mine, other).alias("near_edited"), F.coalesce(likeness(mine, after), F.lit(0.0)).alias("near_next"), *[f"p{i}" for i in range(4)],
    )


def fingerprint_report(docs: DataFrame, radius: int = RADIUS, every: int = 20) -> DataFrame:
    """``compare_with_edits`` and, for ids divisible by ``every``, how many documents are near.

    Null text is empty; an empty table gives no rows; extra columns are ignored.
    """
    done = cut(compare_with_edits(docs))
    near = near_counts(done, radius, every).groupBy("doc_id").agg(F.max("near_docs").alias("near_docs"))
    return done.drop("p0", "p1", "p2", "p3").join(near, "doc_id", "left")
