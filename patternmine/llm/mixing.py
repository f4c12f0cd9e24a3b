"""Mixing sources to target weights with a low-discrepancy schedule.

Slot ``i`` takes point ``i`` of a low-discrepancy sequence (golden ratio or van
der Corput); cumulative target shares map it to a source; the slots of a source
are ranked.  A source's documents stand in a shuffled order, end to end, as often
as its target needs; rank ``r`` takes block ``r`` of that line: equal numbers of
words, the last one cut at the target.  So any first part of the schedule is near
the target shares, and the mix is read in the order of the slots.

Tail: the schedule has as many slots as the targets need in all.  A source that
the sequence gave fewer ranks than it needs (a few, by the discrepancy) gets the
missing ones after the last slot, sources by turns; ranks beyond a target are idle.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from patternmine.llm.util import cut, join_hot, row_key
from patternmine.operators.relational import range_join

#: fixed values: weights of the sources in code point order, repeating
WEIGHTS = (3, 1, 2)
SHARE = 1.5
CAP = 2.0
#: words of a block, whatever the size of the corpus
BLOCK = 256
#: rows of one sorted bucket of a source, and slots of one ranked chunk
BUCKET_ROWS = 1_024
CHUNK_SLOTS = 4_096
#: words of one output partition of the mixed corpus, at most
PART_WORDS = 8_000_000
PHI = 0.6180339887498949


def golden(i: Column) -> Column:
    """frac(i * phi), in two parts so that large i lose no digits."""
    high, low = (i / F.lit(1 << 20)).cast("long"), F.pmod(i, F.lit(1 << 20))
    return F.pmod(F.pmod(high * F.lit((PHI * (1 << 20)) % 1.0), F.lit(1.0)) + low * F.lit(PHI), F.lit(1.0))


def van_der_corput(i: Column) -> Column:
    """The binary digits of i behind the point, in reverse."""
    return F.conv(F.rpad(F.reverse(F.bin(i)), 52, "0"), 2, 10).cast("double") / F.lit(float(1 << 52))


def count_words(text):
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """One row per source: (skey, source, sid, n_docs, source_size, weight, target).

    Targets share ``share`` times all words by weight; none exceeds ``cap`` times
    its source; what is cut off is shared again.  That is one level for all
    sources below their cap, found from sums over sources sorted by cap / weight.
    """
    by = sizes.groupBy("skey").agg(F.first("source").alias("source"), F.count(F.lit(1)).alias("n_docs"), F.sum("size").alias("source_size"))
    everything = Window.partitionBy()
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    table = by.withColumn("sid", rank).withColumn("weight", F.get(F.array(*[F.lit(float(w)) for w in weights]), F.pmod(F.col("sid") - 1, F.lit(len(weights)))))
    table = table.withColumn("cap", F.col("source_size") * F.lit(cap)).withColumn("total", F.sum("source_size").over(everything) * F.lit(share))
    order = Window.orderBy(F.col("cap") / F.col("weight"), "sid").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    below = F.sum("cap").over(order) - F.col("cap")
    above = F.sum("weight").over(everything) - F.sum("weight").over(order) + F.col("weight")
    table = table.withColumn("level", (F.col("total") - below) / above)
    fits = F.when(F.col("level") <= F.col("cap") / F.col("weight"), F.struct(F.col("cap") / F.col("weight"), F.col("level")))
    table = table.withColumn("level", F.min(fits).over(everything)["level"])
    target = F.when(F.col("level").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("level") * F.col("weight")))
    return table.withColumn("target", target).select("skey", "source", "sid", "n_docs", "source_size", "weight", "target")


def schedule(sources: DataFrame, slots: int, points: Callable[[Column], Column] = golden) -> DataFrame:
    """(slot, sid, rank): points mapped through cumulative targets and ranked per source."""
    spark = sources.sparkSession
    order = Window.orderBy("sid").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    shares = sources.select("sid", (F.col("target") / F.sum("target").over(Window.partitionBy())).alias("p"))
    shares = shares.withColumn("high", F.sum("p").over(order))
    last = F.col("sid") == F.max("sid").over(Window.partitionBy())
    shares = shares.select("sid", F.lag("high", 1, 0.0).over(Window.orderBy("sid")).alias("low"), F.when(last, F.lit(2.0)).otherwise(F.col("high")).alias("high"))
    dealt = spark.range(slots).select(F.col("id").alias("slot"), points(F.col("id")).alias("u"))
    # the bins only route; more bins than points of a chunk would not help
    dealt = range_join(dealt, shares.withColumn("high", F.least("high", F.lit(1.0 + 1 / 8192))), "u", "low", "high", 1 / 4096).select("slot", "sid")
    dealt = dealt.withColumn("chunk", (F.col("slot") / F.lit(CHUNK_SLOTS)).cast("long"))
    counts = dealt.groupBy("sid", "chunk").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("sid").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("sid", "chunk", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    inside = F.row_number().over(Window.partitionBy("sid", "chunk").orderBy("slot"))
    return dealt.withColumn("inside", inside).join(bases, ["sid", "chunk"]).select("slot", "sid", (F.col("base") + F.col("inside") - 1).alias("rank"))


def needed_slots(sources: DataFrame, block: int) -> DataFrame:
    """(sid, goal, need): whole words of the target and the blocks they take."""
    goal = F.floor("target").cast("long")
    return sources.select("sid", goal.alias("goal"), F.ceil(goal / F.lit(block)).cast("long").alias("need"))


def full_schedule(sources: DataFrame, block: int = BLOCK, points: Callable[[Column], Column] = golden) -> tuple[DataFrame, int]:
    """((slot, sid, rank) of the ranks that take words, tail included; number of slots before the tail)."""
    plan = cut(needed_slots(sources, block), 1)
    got = plan.agg(F.sum("need"), F.max("sid")).first()
    slots, most = got[0] or 0, got[1] or 0
    dealt = cut(schedule(sources, slots, points))
    have = dealt.groupBy("sid").agg(F.count(F.lit(1)).alias("have"))
    short = plan.join(have, "sid", "left").withColumn("have", F.coalesce("have", F.lit(0))).filter(F.col("have") < F.col("need"))
    tail = short.select("sid", "have", F.explode(F.sequence(F.col("have"), F.col("need") - 1)).alias("rank"))
    tail = tail.select((F.lit(slots) + (F.col("rank") - F.col("have")) * F.lit(most) + F.col("sid") - 1).alias("slot"), "sid", "rank")
    used = dealt.join(F.broadcast(plan) if _few(plan) else plan, "sid").filter(F.col("rank") < F.col("need"))
    return used.select("slot", "sid", "rank").unionByName(tail), slots


def _few(plan: DataFrame, most: int = 10_000) -> bool:
    """Whether the table of sources is small enough to broadcast; it is counted, not assumed."""
    return plan.limit(most + 1).count() <= most


def shuffled(docs: DataFrame, sources: DataFrame, seed: int = 17) -> DataFrame:
    """Documents in a fixed shuffled order per source: adds sid, row identity and word offset.

    The order is by a hash of the row; buckets of it are sorted apart and put end
    to end by the sums of the buckets before, so no source is sorted in one task.
    """
    u = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col("__k1"), F.col("__k2")), 11) / F.lit(float(1 << 53))
    dealt = join_hot(docs, sources.select("skey", "sid", "n_docs", "source_size", "target", F.col("n_docs").alias("__w")), ["skey"], "__w")
    dealt = dealt.withColumn("__u", u).withColumn("__bucket", F.floor(F.col("__u") * F.ceil(F.col("n_docs") / F.lit(BUCKET_ROWS))).cast("long"))
    w = Window.partitionBy("sid", "__bucket").orderBy("__u", "__k1", "__k2")
    sums = dealt.groupBy("sid", "__bucket").agg(F.sum("size").alias("n"))
    before = Window.partitionBy("sid").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    bases = sums.select("sid", "__bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("__base"))
    ranked = dealt.withColumn("__row", F.row_number().over(w)).withColumn("__run", F.sum("size").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size"))
    return ranked.join(bases, ["sid", "__bucket"]).withColumn("offset", F.col("__base") + F.col("__run")).drop("__u", "__run", "__base", "skey")


def takes(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP, block: int = BLOCK, seed: int = 17, points: Callable[[Column], Column] = golden) -> tuple[DataFrame, DataFrame, int]:
    """(documents with offsets, pieces taken, slots before the tail).

    ``docs`` has doc_id, source, text.  Pieces: (sid, bucket, row, turn, slot,
    from, words) are the word ranges of a document that a slot takes; a turn is
    one pass over the source.
    """
    keys = [row_key(docs).alias("__k1"), row_key(docs, 1).alias("__k2")]
    sized = cut(docs.select("doc_id", count_words(F.col("text")).alias("size"), "source", F.coalesce(F.concat(F.lit("="), F.col("source")), F.lit("")).alias("skey"), *keys))
    sources = cut(source_targets(sized, weights, share, cap), 1)
    placed = cut(shuffled(sized, sources, seed))
    slots, n = full_schedule(sources, block, points)
    turns = F.sequence(F.lit(0), F.greatest(F.ceil(F.floor("target") / F.greatest("source_size", F.lit(1))), F.lit(1)).cast("int") - 1)
    lines = placed.filter("size > 0").select("sid", "__bucket", "__row", "offset", "size", "source_size", F.floor("target").cast("long").alias("goal"), F.explode(turns).alias("turn"))
    lines = lines.withColumn("begin", F.col("turn") * F.col("source_size") + F.col("offset")).withColumn("end", F.least(F.col("begin") + F.col("size"), F.col("goal"))).filter("begin < end")
    ranks = F.sequence((F.col("begin") / F.lit(block)).cast("long"), ((F.col("end") - 1) / F.lit(block)).cast("long"))
    parts = lines.select("sid", "__bucket", "__row", "turn", "begin", "end", F.explode(ranks).alias("rank"))
    first, last = F.greatest("begin", F.col("rank") * F.lit(block)), F.least("end", (F.col("rank") + 1) * F.lit(block))
    met = parts.join(slots, ["sid", "rank"])
    return placed, met.select("sid", "__bucket", "__row", "turn", "slot", (first - F.col("begin")).alias("from"), (last - first).alias("words")), n


_ROW = ["sid", "__bucket", "__row"]


def mix(docs: DataFrame, **how) -> DataFrame:
    """(doc_id, size, source_size, target, taken, first_slot), one row per document.

    ``taken`` sums the words of the slots that take any of it, ``first_slot`` is
    where the mix first meets it (null: not at all).  Null text has no words;
    null sources are one source, the last; empty tables give no rows; a repeated
    row is another document; extra columns are ignored.
    """
    placed, met, _ = takes(docs, **how)
    got = met.groupBy(*_ROW).agg(F.sum("words").alias("taken"), F.min("slot").alias("first_slot"))
    return placed.join(got, _ROW, "left").select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), "first_slot")


def mix_documents(docs: DataFrame, **how) -> DataFrame:
    """The mixed corpus in the order of the schedule: a row of ``docs`` for each
    turn in which words of it are taken, at the first slot that takes them.

    A document at the border of a target keeps the words taken (its first ones),
    joined by single spaces.  Rows that agree in all columns are as many
    documents, each with its own place.  Partitions follow each other in slot
    order and are sorted inside; each has about as many words.
    """
    placed, met, n = takes(docs, **how)
    turns = met.groupBy(*_ROW, "turn").agg(F.min("slot").alias("slot"), F.sum("words").alias("words"))
    chosen = placed.join(turns, _ROW).select("__k1", "__k2", "slot", "words")
    taken = chosen.groupBy("__k1", "__k2").agg(F.collect_list(F.struct("slot", "words")).alias("__takes"))
    rows = placed.groupBy("__k1", "__k2").agg(F.count(F.lit(1)).alias("__rows"))
    taken = cut(taken.join(rows, ["__k1", "__k2"]))
    keyed = docs.withColumn("__k1", row_key(docs)).withColumn("__k2", row_key(docs, 1))
    # the takes are the small side: hashed, so that texts stream past them
    met = keyed.join(taken.hint("shuffle_hash"), ["__k1", "__k2"])
    if not taken.filter("__rows > 1").isEmpty():
        met = met.filter("__rows = 1").unionByName(met.filter("__rows > 1").dropDuplicates(["__k1", "__k2"]))
    each = met.select(*docs.columns, F.explode("__takes").alias("__t"))
    whole = F.col("__t.words") >= count_words(F.col("text"))
    words = F.split(F.btrim(F.col("text"), F.lit(" \t\n\x0b\x0c\r")), "[\\x20\\x09-\\x0D]+")
    out = each.withColumn("text", F.when(whole, F.col("text")).otherwise(F.array_join(F.slice(words, 1, F.col("__t.words").cast("int")), " ")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast("long"))
    block = how.get("block", BLOCK)
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), n * block // PART_WORDS + 1)
    part = F.least(F.floor(F.col("__t.slot") * F.lit(parts) / F.lit(max(n, 1))), F.lit(parts - 1)).cast("int")
    return out.repartitionById(parts, part).sortWithinPartitions("__t.slot").select(*docs.columns)
