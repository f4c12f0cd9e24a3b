"""N-gram Jaccard join: sets of four-word shingles linked at a Jaccard of 0.85.

The join is size-aware.  Sets up to a boundary size enumerate the subsets of a
fixed size (per level of the larger set) that any linked partner must share;
larger sets are found through inverted lists of their rarest shingles.  The
boundary is the one of least estimated cost.  A few very frequent shingles
(at most 262,144, found by count) come last in the order of rarity.

Equal sets are one node.  In each list every node is first compared with one
pivot; links are contracted to components; only pairs of different components
that share a list and whose positions allow a link are compared after that, so
a large group of copies never makes all its pairs, and no link is lost.

Rows are nodes by a key, a 64-bit hash of the row, so rows that share a doc_id
but not a text stay apart; rows of equal sets are one node, the least key.
"""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from patternmine.llm.components import components, replace
from patternmine.llm.flat import Flat, mix, pieces
from patternmine.llm.util import cut, cut_counting, drop, join_hot, release, row_key

WORDS = 4
#: a link: 100 * common >= PERCENT * union
PERCENT = 85
HEAVY_TOKENS = 262_144
HEAVY_FROM = 4
SAMPLE_SHINGLES = 1_000_000
PIECE = 2_000_000
LARGEST_BOUNDARY = 20
BLOCK_ROWS = 256
#: turns of pivots on lists of at least LONG_LIST nodes before pairs are made
ROUNDS = 1
LONG_LIST = 48
_BITMAP_WORDS = 1 << 20
#: sets that a worker remembers having written
_REMEMBERED = 500_000


def shared_least(n: int, percent: int = PERCENT) -> int:
    """Least overlap of a set of ``n`` with any linked set: ceil(percent * n / 100)."""
    return -(-percent * n // 100)


def prefix_length(n: int, percent: int = PERCENT) -> int:
    return n - shared_least(n, percent) + 1


def subset_levels(n: int, boundary: int, percent: int = PERCENT) -> list[tuple[int, int]]:
    """(level, subset size) for a small set: the level is the size of the larger partner."""
    top = min(boundary, 100 * n // percent)
    return [(m, c) for m in range(n, top + 1) if (c := shared_least(m, percent)) <= n]


def choose_boundary(sizes: dict[int, int], list_length: float, percent: int = PERCENT) -> int:
    """Boundary of least cost: subsets written by small sets against list entries met by large ones."""
    def cost(b: int) -> float:
        total = 0.0
        for n, count in sizes.items():
            if n <= b:
                total += count * sum(comb(n, c) for _, c in subset_levels(n, b, percent))
            if n >= shared_least(b + 1, percent):
                total += count * prefix_length(n, percent) * (1 + list_length)
        return total

    return min(range(LARGEST_BOUNDARY + 1), key=lambda b: (cost(b), b))


@lru_cache(maxsize=4096)
def _subsets(n: int, size: int) -> np.ndarray:
    return np.array(list(combinations(range(n), size)), np.int64)


def shingle_sets(texts: pa.Array, words: int = WORDS) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; one hash for a text of fewer words."""
    f = Flat(texts)
    f.find_words()
    h = f.word_hashes()
    first = f.first
    rolled = mix(h)
    for k in range(1, words):
        nxt = np.zeros_like(rolled)
        if len(h) > k:
            nxt[:-k] = h[k:]
        rolled = mix(rolled * np.uint64(3) + nxt)
    out = []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= words:
            out.append(np.unique(rolled[a : b - words + 1]))
        elif b > a:
            whole = np.uint64(b - a)
            for x in h[a:b]:
                whole = mix(np.array([whole], np.uint64) * np.uint64(5) + x)[0]
            out.append(np.array([whole], np.uint64))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def _signed(x: np.ndarray) -> np.ndarray:
    return x.astype(np.uint64).view(np.int64)


def _identity(u: np.ndarray) -> tuple[int, int]:
    d = xxhash.xxh3_128_digest(u.tobytes())
    return int.from_bytes(d[:8], "big", signed=True), int.from_bytes(d[8:], "big", signed=True)


def sketches(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """(key, doc_id, n, s1, s2, often, times) of rows (key, doc_id, text): size and identity of each set.

    After each million shingles, and at a task's end, comes a row with
    n = -1 that holds the shingles which more than one of these sets has.  They
    only decide which shingles come last in the order of rarity; the join is
    exact with any order.
    """

    def frame(keys, docs_, n, ids, often, times):
        ends = [0, *np.cumsum([len(x) for x in often]).tolist()]
        token = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(_signed(np.concatenate(often))))
        count = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(times), pa.int32()))
        return pa.RecordBatch.from_arrays(
            [keys, docs_, pa.array(n, pa.int64()), pa.array([x for x, _ in ids], pa.int64()), pa.array([x for _, x in ids], pa.int64()), token, count],
            names=["key", "doc_id", "n", "s1", "s2", "often", "times"],
        )

    def repeated(held):
        token, c = np.unique(np.concatenate(held), return_counts=True)
        return frame(pa.array([None], pa.int64()), pa.array([None], pa.int64()), [-1], [(0, 0)], [token[c > 1]], [c[c > 1]])

    def run(batches):
        held, size = [], 0
        none = np.zeros(0, np.uint64)
        for batch in batches:
            for part in pieces(batch, "text", PIECE):
                sets = shingle_sets(part.column(2), words)
                yield frame(part.column(0), part.column(1).cast(pa.int64()), [len(u) for u in sets], [_identity(u) for u in sets], [none] * len(sets), [none] * len(sets))
                held += sets
                size += sum(map(len, sets))
                if size > SAMPLE_SHINGLES:
                    yield repeated(held)
                    held, size = [], 0
        if held:
            yield repeated(held)

    return docs.select("key", "doc_id", "text").mapInArrow(run, "key long, doc_id long, n long, s1 long, s2 long, often array<long>, times array<int>")


def signature_rows(docs: DataFrame, heavy: np.ndarray, boundary: int, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(token, s1, key, n, pos) of rows (key, text): subsets of small sets, prefixes of large ones."""
    lists_from = shared_least(boundary + 1, percent)

    def run(batches):
        seen: dict[int, int] = {}
        for batch in batches:
            for part in pieces(batch, "text", PIECE):
                tokens, owners, places = [], [], []
                names, sizes, ids = [], [], []
                if len(seen) > _REMEMBERED:
                    seen.clear()
                for key, u in zip(part.column(0).to_pylist(), shingle_sets(part.column(1), words), strict=True):
                    n = len(u)
                    if not n:
                        continue
                    s1 = _identity(u)[0]
                    if seen.get(s1, key + 1) <= key:  # an equal set with a smaller key has written these rows
                        continue
                    seen[s1] = key
                    own = len(names)
                    names.append(s1)
                    sizes.append(n)
                    ids.append(key)
                    if n <= boundary:
                        scrambled = mix(u)
                        for level, size in subset_levels(n, boundary, percent):
                            subsets = mix(scrambled[_subsets(n, size)].sum(axis=1, dtype=np.uint64) + np.uint64(level * 1_000_003 + size))
                            tokens.append(subsets)
                            owners.append(np.full(len(subsets), own))
                            places.append(np.zeros(len(subsets), np.int64))
                    if n >= lists_from:
                        head = _rarest_first(u, heavy)[: prefix_length(n, percent)]
                        tokens.append(head)
                        owners.append(np.full(len(head), own))
                        places.append(np.arange(len(head)))
                if names:
                    own = np.concatenate(owners)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(_signed(np.concatenate(tokens))), pa.array(np.array(names, np.int64)[own]), pa.array(np.array(ids, np.int64)[own]), pa.array(np.array(sizes, np.int32)[own], pa.int32()), pa.array(np.concatenate(places), pa.int32())],
                        names=["token", "s1", "key", "n", "pos"],
                    )

    return docs.select("key", "text").mapInArrow(run, "token long, s1 long, key long, n int, pos int")


def _needed(a, b, percent):
    """Least overlap of two linked sets of sizes a and b, times (100 + percent)."""
    return (a + b) * F.lit(percent)


def _feasible(n, pos, m, qos, percent):
    return F.least(n - pos, m - qos) * F.lit(100 + percent) >= _needed(n, m, percent)


def _bitmap(ids: DataFrame) -> np.ndarray:
    """A bitmap of hashed ids, of one size whatever the data; it only spares work (hits are joined exactly)."""
    h = F.pmod(F.xxhash64("id"), F.lit(_BITMAP_WORDS * 64))
    rows = ids.select((h / 64).cast("long").alias("w"), F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(h, F.lit(64)).cast("int")).alias("b")).groupBy("w").agg(F.bit_or("b").alias("b")).toArrow()
    out = np.zeros(_BITMAP_WORDS, np.int64)
    out[rows.column("w").to_numpy()] = rows.column("b").to_numpy()
    return out


def _rarest_first(u: np.ndarray, heavy: np.ndarray) -> np.ndarray:
    """The order of rarity: by hash, the very frequent shingles last."""
    if not len(heavy):
        return u
    at = np.searchsorted(heavy, u)
    at[at == len(heavy)] = 0
    often = heavy[at] == u
    return np.concatenate([u[~often], u[often]]) if often.any() else u


def set_table(docs: DataFrame, ids: DataFrame, words: int = WORDS, heads: tuple[np.ndarray, int] | None = None) -> DataFrame:
    """(id, n, items) for the rows (key, text) whose key is in ``ids`` (and perhaps a few others).

    ``heads`` = (very frequent shingles, percent) gives only the prefix of each set.
    """
    bits = _bitmap(ids)
    slot = F.pmod(F.xxhash64("key"), F.lit(_BITMAP_WORDS * 64)).alias("slot")

    def run(batches):
        for batch in batches:
            slots = batch.column(2).to_numpy()
            wanted = (bits[slots >> 6] >> (slots & 63)) & 1
            batch = batch.filter(pa.array(wanted.astype(bool)))
            for part in pieces(batch, "text", PIECE) if batch.num_rows else ():
                sets = shingle_sets(part.column(1), words)
                sizes = pa.array([len(x) for x in sets], pa.int32())
                if heads:
                    sets = [_rarest_first(u, heads[0])[: prefix_length(len(u), heads[1])] if len(u) else u for u in sets]
                ends = np.concatenate([np.zeros(1, np.int64), np.cumsum([len(x) for x in sets])])
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(_signed(np.concatenate(sets))))
                yield pa.RecordBatch.from_arrays([part.column(0), sizes, lists], names=["id", "n", "items"])

    rows = docs.select("key", "text", slot)
    return rows.mapInArrow(run, "id long, n int, items array<long>")


def _attach(pairs: DataFrame, column: str, other: str, sets: DataFrame, name: str) -> DataFrame:
    """The set of ``column`` joined to each pair.  A node in more than a block of pairs
    is spread over as many salts as it has blocks."""
    salts = cut(pairs.groupBy(column).agg(F.ceil(F.count(F.lit(1)) / F.lit(BLOCK_ROWS)).cast("int").alias("__salts")))
    salted = pairs.join(salts, column).withColumn("__salt", F.pmod(F.xxhash64(other), F.col("__salts")).cast("int"))
    copies = sets.join(salts.select(F.col(column).alias("id"), "__salts").hint("shuffle_hash"), "id")
    copies = copies.select(F.col("id").alias(column), F.explode(F.sequence(F.lit(0), F.col("__salts") - 1)).alias("__salt"), F.struct("n", "items").alias(name))
    return salted.drop("__salts").join(copies, [column, "__salt"]).drop("__salt")


def _with_sets(pairs: DataFrame, docs: DataFrame, words: int, heads=None) -> DataFrame:
    ids = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    sets = set_table(docs, ids, words, heads)
    return _attach(_attach(pairs, "a", "b", sets, "x"), "b", "a", sets, "y")


def verified(pairs: DataFrame, docs: DataFrame, heavy: np.ndarray, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """Of the candidate pairs (a, b) of keys, those that are linked, by their exact sets.

    Prefixes are compared first: of two sets, what lies behind the prefix that
    ends earlier is at most its rest, so the overlap is at most the common part
    of the prefixes plus the longer rest.  Only pairs that can still be linked
    have their whole sets fetched.
    """
    pairs = cut(pairs)
    heads = _with_sets(pairs, docs, words, (heavy, percent))
    rest = F.greatest(F.col("x.n") - F.size("x.items"), F.col("y.n") - F.size("y.items"))
    most = F.size(F.array_intersect("x.items", "y.items")) + rest
    hopeful = cut(heads.filter(most * F.lit(100 + percent) >= _needed(F.col("x.n"), F.col("y.n"), percent)).select("a", "b"))
    both = _with_sets(hopeful, docs, words)
    common = F.size(F.array_intersect("x.items", "y.items"))
    return both.filter(common * F.lit(100 + percent) >= _needed(F.col("x.n"), F.col("y.n"), percent)).select("a", "b")


def most_frequent(counts: DataFrame, most: int) -> np.ndarray:
    """Sorted tokens of (token, c) whose count reaches the least level that at most ``most`` reach.

    Levels are eighths of a power of two, so their table is small however many
    tokens there are, and no task sorts them all.
    """
    level = F.floor(F.log2("c") * 8)
    levels = sorted(((r["l"], r["k"]) for r in counts.groupBy(level.alias("l")).agg(F.count(F.lit(1)).alias("k")).collect()), reverse=True)
    total, least = 0, None
    for at, k in levels:
        total += k
        if total > most:
            break
        least = at
    if least is None:
        return np.zeros(0, np.uint64)
    return np.sort(counts.filter(level >= least).select("token").toArrow().column("token").to_numpy().view(np.uint64))


def linked_rows(docs: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(key, doc_id, n, s1, s2, node) per row of (key, doc_id, text): ``node`` names its component.

    A row without words has no shingles and is its own component.
    """
    sketch = cut(sketches(docs, words))
    docs = docs.select("key", "text")
    repeats = sketch.filter("n < 0").select(F.explode(F.arrays_zip("often", "times")).alias("r")).select(F.col("r.often").alias("token"), F.col("r.times").alias("c"))
    heavy = most_frequent(cut(repeats.groupBy("token").agg(F.sum("c").alias("c")).filter(F.col("c") >= HEAVY_FROM)), HEAVY_TOKENS)
    members = cut(sketch.filter("n >= 0").select("key", "doc_id", "n", "s1", "s2"))
    drop(docs.sparkSession, sketch)
    release(docs.sparkSession)
    classes = members.filter("n > 0").groupBy("s1", "s2").agg(F.count(F.lit(1)).alias("__w"), F.min("key").alias("node"))
    small = {r["n"]: r["c"] for r in members.filter(F.col("n").between(1, LARGEST_BOUNDARY + 4)).groupBy("n").agg(F.count(F.lit(1)).alias("c")).collect()}
    boundary = choose_boundary(small, list_length=4.0, percent=percent)
    lists_from = shared_least(boundary + 1, percent)

    rows = signature_rows(docs, heavy, boundary, words, percent).repartition("token")
    nodes = rows.groupBy("token", "s1").agg(F.min("key").alias("node"), F.max("n").alias("n"), F.max("pos").alias("pos"))
    lists = Window.partitionBy("token")
    shared = cut(nodes.select("token", "node", "n", "pos", F.count(F.lit(1)).over(lists).alias("m")).filter("m > 1"))
    # the pivot of a list is the member that meets most others in all its lists: the middle of a group
    weight = shared.groupBy("node").agg(F.sum("m").alias("met"), F.count(F.lit(1)).alias("k"))
    pivot = F.first(F.struct("node", "n", "pos")).over(lists.orderBy(F.desc("met"), "node"))
    stars = shared.join(weight, "node").withColumn("pivot", pivot).filter((F.col("node") != F.col("pivot.node")) & _feasible(F.col("n"), F.col("pos"), F.col("pivot.n"), F.col("pivot.pos"), percent))
    # each node tries the pivot that it shares most lists with; other pairs wait for the second round
    best = stars.groupBy("node", F.col("pivot.node").alias("with")).agg(F.count(F.lit(1)).alias("c"))
    best = best.groupBy("node").agg(F.max(F.struct("c", (-F.col("with")).alias("less"))).alias("best"))
    stars = best.select("node", (-F.col("best.less")).alias("with")).select(F.least("node", "with").alias("a"), F.greatest("node", "with").alias("b")).distinct()
    found = components(verified(stars, docs, heavy, words, percent))
    release(docs.sparkSession)

    for turn in range(ROUNDS):
        # long lists only: each member tries the list's pivot of this turn, so that groups grow together
        far = _placed(shared.filter(F.col("m") >= LONG_LIST), weight, found)
        pivot = F.first(F.struct("node", "n", "pos", "comp", "k")).over(lists.orderBy(F.xxhash64("node", F.lit(turn))))
        tried = far.withColumn("q", pivot).filter(
            (F.col("comp") != F.col("q.comp")) & _feasible(F.col("n"), F.col("pos"), F.col("q.n"), F.col("q.pos"), percent) & _enough(F.col("n"), F.col("k"), F.col("q.n"), F.col("q.k"), percent, lists_from)
        )
        tried = tried.select(F.least("node", "q.node").alias("a"), F.greatest("node", "q.node").alias("b")).distinct()
        found = _grown(found, verified(tried, docs, heavy, words, percent))
        release(docs.sparkSession)
    placed = _placed(shared, weight, found).drop("met", "m")
    least = F.greatest(F.min("n").over(lists), F.ceil(F.col("n") * percent / 100)).cast("long")
    useful = (F.min("comp").over(lists) != F.max("comp").over(lists)) & ((F.col("n") - F.col("pos")) * (100 + percent) >= _needed(F.col("n"), least, percent))
    open_rows = placed.withColumn("__keep", useful).filter("__keep").drop("__keep")
    again = open_rows.withColumn("m", F.count(F.lit(1)).over(lists)).withColumn("__two", F.min("comp").over(lists) != F.max("comp").over(lists)).filter("__two")
    found = _grown(found, verified(_cross_pairs(cut(again), percent, lists_from), docs, heavy, words, percent))

    rooted = classes.join(found, "node", "left").select("s1", "s2", "__w", F.coalesce("root", "node").alias("__node"))
    joined = join_hot(members, rooted, ["s1", "s2"], "__w")
    return joined.select("key", "doc_id", "n", "s1", "s2", F.when(F.col("n") == 0, F.col("key")).otherwise(F.col("__node")).alias("node"))


def link_components(docs: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id) per row.

    component_id is the least doc_id reachable by links.  Texts without words
    (null, empty) have no shingles and are linked with nothing.  Rows of one
    doc_id with different texts are nodes of their own; rows that repeat both are
    one node and appear each.  Rows without doc_id link others as any row does; a
    component without any doc_id has no component_id.  Extra columns are ignored.
    """
    rows = cut(linked_rows(docs.select(F.xxhash64("doc_id", "text").alias("key"), "doc_id", "text"), words, percent))
    least = rows.groupBy("node").agg(F.min("doc_id").alias("component_id"), F.count(F.lit(1)).alias("__w"))
    joined = join_hot(rows.select("doc_id", F.col("n").alias("n_shingles"), "node"), least.filter("__w > 1"), ["node"], "__w")
    return joined.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def _placed(shared: DataFrame, weight: DataFrame, found: DataFrame) -> DataFrame:
    """Rows of the lists with the node's component and how many lists it shares with anyone."""
    info = weight.select("node", "k").join(found, "node", "left").select("node", "k", F.coalesce("root", "node").alias("comp"))
    return shared.join(info, "node")


def _grown(found: DataFrame, links: DataFrame) -> DataFrame:
    """Components with further links: roots follow, nodes met for the first time are added."""
    links, n = cut_counting(links, F.lit(True))
    if not n:
        return found
    merged = components(replace(replace(links, "a", found), "b", found).filter("a <> b"))
    return cut(replace(found, "root", merged).unionByName(merged.join(found.select("node"), "node", "left_anti")))


def _enough(an, ak, bn, bk, percent: int, lists_from: int):
    """Whether the numbers of shared lists allow a link: the common part of two prefixes is at
    most the smaller number, what lies behind at most the longer rest (small sets pass)."""
    rest = F.ceil(F.greatest(an, bn) * F.lit(percent) / F.lit(100)) - 1
    return (F.least(an, bn) < lists_from) | ((F.least(ak, bk) + rest) * F.lit(100 + percent) >= _needed(an, bn, percent))


def _cross_pairs(rows: DataFrame, percent: int, lists_from: int) -> DataFrame:
    """Pairs of different components in one list that may be linked, as far as the positions in
    this list and the numbers of shared lists tell (the latter from ``lists_from`` shingles on).

    Lists longer than a block are cut into blocks, and each pair of blocks is a
    join key of its own, so a long list is spread over many tasks.
    """
    parts = F.ceil(F.col("m") / F.lit(BLOCK_ROWS)).cast("int")
    own = rows.withColumn("parts", parts).withColumn("own", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    spread = own.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    left = spread.select("token", F.col("own").alias("r"), F.col("other").alias("c"), F.col("node").alias("a"), F.col("n").alias("an"), F.col("pos").alias("ap"), F.col("comp").alias("ac"), F.col("k").alias("ak"))
    right = spread.select("token", F.col("other").alias("r"), F.col("own").alias("c"), F.col("node").alias("b"), F.col("n").alias("bn"), F.col("pos").alias("bp"), F.col("comp").alias("bc"), F.col("k").alias("bk"))
    enough = _enough(F.col("an"), F.col("ak"), F.col("bn"), F.col("bk"), percent, lists_from)
    met = left.join(right, ["token", "r", "c"]).filter(enough & (F.col("a") < F.col("b")) & (F.col("ac") != F.col("bc")) & _feasible(F.col("an"), F.col("ap"), F.col("bn"), F.col("bp"), percent))
    return met.select("a", "b").distinct()


def first_of_each(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """One row of ``docs`` of each component: the least doc_id, a missing one last; of rows that
    share it, the least hash.  Of rows that agree in all columns one stays.  Rows without words stay.
    """
    keyed = docs.withColumn("__key", row_key(docs))
    rows = cut(linked_rows(keyed.select(F.col("__key").alias("key"), "doc_id", "text"), words, percent).filter("n > 0").select("key", "doc_id", "node"))
    heads = rows.groupBy("node").agg(F.count(F.lit(1)).alias("__w"), F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "key")).alias("head")).filter("__w > 1")
    gone = join_hot(rows, heads, ["node"], "__w").filter(F.col("head").isNotNull() & (F.col("key") != F.col("head.key"))).select(F.col("key").alias("__key")).distinct()
    kept = keyed.join(gone.hint("shuffle_hash"), "__key", "left_anti")
    same, n = cut_counting(rows.groupBy(F.col("key").alias("__key")).agg(F.count(F.lit(1)).alias("__n")).filter("__n > 1"), F.lit(True))
    if n:
        marked = kept.join(same.hint("shuffle_hash"), "__key", "left")
        kept = marked.filter("__n IS NULL").unionByName(marked.filter("__n > 1").dropDuplicates(["__key"]))
    return kept.select(*docs.columns)
