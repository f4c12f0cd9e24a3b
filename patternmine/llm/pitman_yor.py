"""LM scoring with a hierarchical Pitman-Yor model.

Tokens are words and one end per text.  Every pair of words is a context
restaurant for the word after it; the pairs with one last word share a parent,
that word's restaurant; all words' restaurants share the root, whose base is
uniform over the known words and one unknown word.  Tables per restaurant and
dish are sampled by Gibbs sweeps at every level, and predictive probabilities are
averaged over samples.

What hangs on one last word is a tree of its own given the root, so words are
dealt to shards, and a shard does all its sweeps without another shuffle:

1. pairs of words: a first seating of the words' restaurants, whose tables are
   the customers of the root (and, counted, the unigrams);
2. the root is seated;
3. all tokens, with the root's probabilities of the shard's words: the restaurants
   of pairs and words are seated, and the tokens of every text are scored.

A word before a very large number of tokens has several trees, dealt by the word
before it; a pair's restaurant is always whole.  Tokens travel as packed columns
with a dictionary of their own, repeats in a text counted.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.llm.flat import Flat, mix, pieces
from patternmine.llm.util import cut, drop, release

#: words whose numbers are sent to all workers (the most frequent ones); those of others go where they occur
LOCAL_WORDS = 262_144
#: words that may have several trees, tokens of one tree, tokens of a shard, tokens packed at once
SPLIT_WORDS = 262_144
TREE_TOKENS = 500_000
SHARD_TOKENS = 1_500_000
PACK_TOKENS = 2_200_000
#: the end token's key; the words' keys are scrambled 64-bit hashes
END_KEY = -7_234_567_890_123_456_789
PARTS, HELD = 7, 2
BURN, SAMPLES = 2, 4
EXACT_COUNT = 48
_GRID = np.geomspace(0.05, 200.0, 24)


def gammaln(x) -> np.ndarray:
    """log gamma of positive numbers: Stirling's series eight places on."""
    x = np.asarray(x, float)
    y = x + 8
    back = np.log(x * (x + 1) * (x + 2) * (x + 3)) + np.log((x + 4) * (x + 5) * (x + 6) * (x + 7))
    return (y - 0.5) * np.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y**3) + 1 / (1260 * y**5) - back



def is_held_out(doc_id) -> bool:
    return doc_id is not None and zlib.crc32(str(doc_id).encode()) % PARTS == HELD


# -- the sampler ---------------------------------------------


def stirling_logs(most: int, d: float) -> np.ndarray:
    """log of the number-like weights of c customers at t tables, [c, t]."""
    s = np.full((most + 1, most + 1), -np.inf)
    s[0, 0] = 0.0
    for c in range(most):
        t = np.arange(most + 1)
        stay = s[c] + np.log(np.maximum(c - t * d, 1e-300))
        s[c + 1] = np.logaddexp(stay, np.concatenate([[-np.inf], s[c, :-1]]))
    return s


def discount_of(counts: np.ndarray) -> float:
    """Estimate from how many dishes were seen once and twice."""
    one, two = int((counts == 1).sum()), int((counts == 2).sum())
    return float(np.clip(one / (one + 2 * two), 0.05, 0.9)) if one else 0.05


def strength_logs(n: np.ndarray, tables: np.ndarray, d: float, times=1) -> np.ndarray:
    """For each strength of the grid, the log probability of so many tables for so many customers, summed."""
    return np.array([(times * (tables * np.log(d) + gammaln(x / d + tables) - gammaln(x / d) - gammaln(x + n) + gammaln(x))).sum() for x in _GRID])


def draw_strength(logs: np.ndarray, rng: np.random.Generator) -> float:
    logs = logs - 0.02 * _GRID
    p = np.exp(logs - logs.max())
    return float(rng.choice(_GRID, p=p / p.sum()))


def seat(c, t, total, p, theta: float, d: float, logs: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    """New numbers of tables of cells with c >= 2 customers.

    ``total`` is the number of tables of the cell's restaurant and ``p`` the
    parent's probability of its dish, both as they were before this sweep.
    """
    out = t.astype(np.int64)
    least = 1
    for most in (4, 12, EXACT_COUNT):
        cells = np.flatnonzero((c > least) & (c <= most))
        least = most
        k = np.arange(most)
        for own in np.array_split(cells, len(cells) * most // 2_000_000 + 1):
            rest = (total[own] - t[own])[:, None]
            weight = logs[c[own], 1 : most + 1] + np.cumsum(np.log(theta + d * (rest + k)), axis=1) + (k + 1) * np.log(p[own])[:, None]
            weight = np.cumsum(np.exp(weight - weight.max(axis=1, keepdims=True)), axis=1)
            out[own] = 1 + (weight < rng.random(len(own))[:, None] * weight[:, -1:]).sum(axis=1)
    r = np.flatnonzero(c > EXACT_COUNT)
    if len(r):
        # many customers: seat them one after another, jumping from new table to new table;
        # where new tables are frequent, in strides of a fifth with a Poisson number of them
        rest, most, p = (total - t)[r], c[r].astype(np.float64), p[r]
        new, j = np.ones(len(r)), np.ones(len(r))
        live = np.arange(len(r))
        while len(live):
            mass = (theta + d * (rest[live] + new[live])) * p[live]
            stride = mass > 4
            if stride.any():
                own = live[stride]
                to = np.minimum(np.ceil(j[own] * 1.2), most[own])
                held = j[own] - d * new[own] + mass[stride]
                fresh = rng.poisson(mass[stride] * np.log1p((to - j[own]) / held))
                new[own] += np.minimum(fresh, to - j[own])
                j[own] = to
            single = ~stride
            on = np.ones(len(live), bool)
            on[stride] = j[live[stride]] < most[live[stride]]
            if single.any():
                own = live[single]
                seated = j[own] - d * new[own]
                with np.errstate(over="ignore"):
                    nxt = np.ceil(np.minimum(seated * rng.random(len(own)) ** (-1.0 / mass[single]), 1e18) + d * new[own])
                nxt = np.maximum(nxt, j[own] + 1)
                ok = nxt <= most[own]
                j[own[ok]] = nxt[ok]
                new[own[ok]] += 1
                on[single] = ok
            live = live[on]
        out[r] = new.astype(np.int64)
    return out


def _drawn(n: np.ndarray, tables: np.ndarray, d: float, rng: np.random.Generator) -> float:
    """A strength for restaurants of ``n`` customers, by the probability of the tables opened."""
    full = n > 0
    if not full.any():
        return 1.0
    # most restaurants are alike: each kind is looked at once
    span = np.int64(tables.max()) + 1
    kinds, times = np.unique(n[full].astype(np.int64) * span + tables[full].astype(np.int64), return_counts=True)
    return draw_strength(strength_logs((kinds // span).astype(float), (kinds % span).astype(float), d, times), rng)


class Level:
    """Restaurants of one context length: cells (restaurant, dish) with customers ``c`` and tables ``t``."""

    def __init__(self, owner: np.ndarray, c: np.ndarray, rng: np.random.Generator):
        self.owner, self.rng = owner, rng
        self.n = int(owner.max()) + 1 if len(owner) else 0
        self.c = c
        self.t = np.minimum(c, 1)
        self.d, self.theta = discount_of(c), 1.0
        self.logs = stirling_logs(EXACT_COUNT, self.d)

    def _totals(self) -> tuple[np.ndarray, np.ndarray]:
        return np.bincount(self.owner, self.c, self.n), np.bincount(self.owner, self.t, self.n)

    def sweep(self, parent: np.ndarray) -> None:
        """Seat every dish anew, given the parent's probability of it in each cell; then the strength."""
        many = np.flatnonzero(self.c >= 2)
        _, tables = self._totals()
        self.t = np.minimum(np.maximum(self.t, np.minimum(self.c, 1)), self.c)
        self.t[many] = seat(self.c[many], self.t[many], tables[self.owner[many]], parent[many], self.theta, self.d, self.logs, self.rng)
        self.theta = _drawn(*self._totals(), self.d, self.rng)

    def predictive(self, parent: np.ndarray) -> np.ndarray:
        n, tables = self._totals()
        fresh = (self.theta + self.d * tables)[self.owner]
        return (self.c - self.d * self.t + fresh * parent) / (n[self.owner] + self.theta)


class Shard:
    """Restaurants of pairs and of their last words, from tokens (u, v, w) with counts and the root's P(w).

    ``u``, ``v``, ``w`` number the shard's words; tokens of count 0 are asked for but not learnt.
    """

    def __init__(self, u, v, w, count, root: np.ndarray, seed):
        rng = np.random.default_rng(seed)
        size = len(root)
        pairs, pair = np.unique(v * size + u, return_inverse=True)
        cells, self.cell = np.unique(pair * size + w, return_inverse=True)
        pair, dish = cells // size, cells % size
        last = (pairs // size)[pair]
        shorter, self.up = np.unique(last * size + dish, return_inverse=True)
        self.root = root[shorter % size]
        _, owner = np.unique(shorter // size, return_inverse=True)
        self.long = Level(pair, np.bincount(self.cell, count, len(cells)).astype(np.int64), rng)
        self.short = Level(owner, np.bincount(self.up, self.long.t, len(shorter)).astype(np.int64), rng)

    def sweep(self) -> None:
        self.long.sweep(self.short.predictive(self.root)[self.up])
        self.short.c = np.bincount(self.up, self.long.t, len(self.short.c)).astype(np.int64)
        self.short.sweep(self.root)

    def probabilities(self, burn: int = BURN, samples: int = SAMPLES) -> np.ndarray:
        """P(w | u, v) of every token given, averaged over ``samples`` sweeps."""
        total = np.zeros(len(self.long.c))
        for i in range(burn + samples):
            self.sweep()
            if i >= burn:
                total += self.long.predictive(self.short.predictive(self.root)[self.up])
        return (total / samples)[self.cell]


# -- tokens in packed columns -----------------------------------------------------


class Pack:
    """Tokens of some texts: ``words`` are their distinct keys (the end among them), ``w`` the number of
    each token's word, ``n`` the tokens of each text, ``ids`` and ``held`` its id and whether it is held out."""

    def __init__(self, held: list[tuple]):
        tokens, n, ids, out = zip(*held, strict=True)
        self.n, self.ids, self.held = np.concatenate(n), pa.concat_arrays(ids), np.concatenate(out)
        self.words, w = np.unique(np.concatenate(tokens), return_inverse=True)
        self.w = w.astype(np.int32)

    def before(self) -> tuple[np.ndarray, np.ndarray]:
        """The numbers of the two tokens before each; before a text are ends."""
        first = np.cumsum(self.n) - self.n
        end = self.w[first[0] + self.n[0] - 1] if len(self.n) else 0
        v = np.concatenate([self.w[:1], self.w[:-1]])
        v[first] = end
        u = np.concatenate([v[:1], v[:-1]])
        u[first] = end
        return u, v


def packs(batches: Iterator[pa.RecordBatch]) -> Iterator[Pack]:
    """Packs of about ``PACK_TOKENS`` tokens."""
    held: list[tuple] = []
    size = 0
    for batch in batches:
        for part in pieces(batch, "text", 3_000_000):
            f = Flat(part.column(1))
            f.find_words()
            tokens = np.insert(f.word_hashes().view(np.int64), f.first[1:], END_KEY)
            ids = part.column(0).cast(pa.int64())
            held.append((tokens, np.diff(f.first) + 1, ids, np.array([is_held_out(x) for x in ids.to_pylist()], bool)))
            size += len(tokens)
            if size > PACK_TOKENS:
                yield Pack(held)
                held, size = [], 0
    if held:
        yield Pack(held)


def _planes(x: np.ndarray) -> bytes:
    """The bytes of numbers, all first bytes before all second ones: equal high bytes compress to nothing."""
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T).tobytes()


def _from_planes(raw: bytes, dtype, n: int, at: int) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8, n * size, at).reshape(size, n).T).view(dtype).ravel()


def _steps(x: np.ndarray) -> np.ndarray:
    return np.diff(x, prepend=x.dtype.type(0))


def squeeze(words: np.ndarray, columns: list[np.ndarray], frequent: np.ndarray) -> bytes:
    """Sorted 64-bit keys and columns of numbers of one length, compressed.

    Keys among the sorted ``frequent`` ones go by their place there.  Columns are
    floats, or non-negative integers below 2 ** 32.
    """
    at, hit = place_of(words, frequent)
    parts = [_planes(_steps(at[hit].astype(np.uint32))), _planes(_steps(words[~hit].view(np.uint64)))]
    kinds = []
    for c in columns:
        if c.dtype.kind != "f":
            c = c.astype(np.uint16 if not len(c) or c.max() < 1 << 16 else np.uint32)
        kinds.append(c.itemsize * (-1 if c.dtype.kind == "f" else 1))
        parts.append(_planes(c))
    head = np.array([int(hit.sum()), len(words), len(columns[0]), len(columns), *kinds], np.int64)
    return zstandard.ZstdCompressor(level=1).compress(b"".join([head.tobytes(), *parts]))


_KINDS = {2: np.uint16, 4: np.uint32, -4: np.float32, -8: np.float64}


def expand(blob: bytes, frequent: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """The keys (sorted, but frequent ones first) and columns of ``squeeze``, with the words renumbered to match."""
    raw = zstandard.ZstdDecompressor().decompress(blob)
    hits, n_words, n, k = np.frombuffer(raw, np.int64, 4).tolist()
    kinds = np.frombuffer(raw, np.int64, k, 32).tolist()
    at = 32 + 8 * k
    near = np.cumsum(_from_planes(raw, np.uint32, hits, at), dtype=np.int64)
    at += 4 * hits
    far = np.cumsum(_from_planes(raw, np.uint64, n_words - hits, at), dtype=np.uint64).view(np.int64)
    at += 8 * (n_words - hits)
    out = []
    for kind in kinds:
        out.append(_from_planes(raw, _KINDS[kind], n, at))
        at += abs(kind) * n
    return np.sort(np.concatenate([frequent[near], far])), out


def place_of(words: np.ndarray, among: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place of each word among sorted keys, and whether it is there."""
    if not len(among):
        return np.zeros(len(words), np.int64), np.zeros(len(words), bool)
    at = np.minimum(np.searchsorted(among, words), len(among) - 1)
    return at, among[at] == words


def _counted(columns: list[np.ndarray], sizes: list[int]) -> tuple[list[np.ndarray], np.ndarray]:
    """Distinct rows of the columns, sorted, and how often each occurs."""
    if math.prod(sizes) >= 1 << 62:  # too wide for one key: number the distinct rows of the first columns
        found, at = np.unique(columns[0].astype(np.int64) * sizes[1] + columns[1], return_inverse=True)
        rows, times = _counted([at, *columns[2:]], [len(found), *sizes[2:]])
        pair = found[rows[0]]
        return [pair // sizes[1], pair % sizes[1], *rows[1:]], times
    key = columns[0].astype(np.int64)
    for c, size in zip(columns[1:], sizes[1:], strict=True):
        key = key * size + c
    rows, times = np.unique(key, return_counts=True)
    out = []
    for size in sizes[:0:-1]:
        out.append(rows % size)
        rows = rows // size
    return [rows, *out[::-1]], times


def _slices(shard: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(shard, positions of its tokens)."""
    order = np.argsort(shard.astype(np.uint16) if len(shard) and shard.max() < 1 << 16 else shard, kind="stable")
    cuts = np.flatnonzero(np.diff(shard[order])) + 1
    for at in np.split(order, cuts) if len(order) else ():
        yield int(shard[at[0]]), at


def _renumbered(size: int, columns: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
    """The numbers below ``size`` that the columns use, and the columns with places among them instead."""
    if sum(map(len, columns)) * 16 > size:
        mark = np.zeros(size, bool)
        for c in columns:
            mark[c] = True
        place = np.cumsum(mark) - 1
        return np.flatnonzero(mark), [place[c] for c in columns]
    used, at = np.unique(np.concatenate(columns), return_inverse=True)
    return used, np.split(at, len(columns))


def _rows(words: np.ndarray, columns: list[np.ndarray], docs: np.ndarray | None = None, frequent: np.ndarray = np.zeros(0, np.int64)) -> bytes:  # noqa: B008
    """Squeezed distinct rows of token numbers (and texts), their words renumbered, with their counts."""
    used, columns = _renumbered(len(words), columns)
    sizes = [len(used)] * len(columns)
    if docs is not None:
        columns, sizes = [*columns, docs], [*sizes, int(docs.max()) + 1]
    rows, times = _counted(columns, sizes)
    return squeeze(words[used], [*rows, times], frequent)


class Router:
    """Which shard a token belongs to: by the word before it, and for very frequent ones by the one before that too."""

    def __init__(self, shards: int, keys: np.ndarray, trees: np.ndarray):
        order = np.argsort(keys)
        self.shards, self.keys, self.trees = shards, keys[order], trees[order]

    def of(self, words: np.ndarray, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        h = mix(words.view(np.uint64))
        home = h[v]  # one number per token
        if len(self.keys):
            at = np.minimum(np.searchsorted(self.keys, words), len(self.keys) - 1)
            trees = np.where(self.keys[at] == words, self.trees[at], 1).astype(np.uint64)
            home = mix(home + mix(h[u] + np.uint64(77)) % trees[v] * np.uint64(0x9E3779B97F4A7C15))
        else:
            home = mix(home)
        return (home % np.uint64(self.shards)).astype(np.int64)


_SHARDED = "shard int, kind int, blob binary, pack long, w long, p double, n long"


def _blob(shard: int, kind: int, blob: bytes, pack: int = 0) -> pa.RecordBatch:
    none = [pa.nulls(1, pa.int64()), pa.nulls(1, pa.float64()), pa.nulls(1, pa.int64())]
    arrays = [pa.array([shard], pa.int32()), pa.array([kind], pa.int32()), pa.array([blob], pa.binary()), pa.array([pack], pa.int64()), *none]
    return pa.RecordBatch.from_arrays(arrays, names=["shard", "kind", "blob", "pack", "w", "p", "n"])


# -- the passes ---------------------------------------------------------------------


def _groups(batches, by: str = "shard") -> Iterator[tuple[int, list[pa.RecordBatch]]]:
    """Rows of one key after another; they come sorted by it."""
    now, held = None, []
    for b in batches:
        key = b.column(by).to_numpy()
        for at in np.split(np.arange(len(key)), np.flatnonzero(np.diff(key)) + 1):
            if not len(at):
                continue
            if now is not None and key[at[0]] != now:
                yield now, held
                held = []
            now = int(key[at[0]])
            held.append(b.slice(int(at[0]), len(at)))
    if held:
        yield now, held


def _of_kind(rows: list[pa.RecordBatch], kind: int) -> list[tuple[int, bytes]]:
    """(pack, blob) of the rows of a kind."""
    return [(p, x) for b in rows for k, p, x in zip(b.column("kind").to_pylist(), b.column("pack").to_pylist(), b.column("blob").to_pylist(), strict=True) if k == kind]


def _merged(read: list[tuple[np.ndarray, list[np.ndarray]]], numbered: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """One dictionary for several packs, and their columns end to end; the first ``numbered`` ones are renumbered."""
    words = np.unique(np.concatenate([w for w, _ in read]))
    places = [np.searchsorted(words, w) for w, _ in read]
    k = len(read[0][1])
    return words, [np.concatenate([at[c[i]] if i < numbered else c[i] for at, (_, c) in zip(places, read, strict=True)]) for i in range(k)]


def word_table(docs: DataFrame, shards: int, seed: int) -> DataFrame:
    """(w, n, q): how often a word occurs in training texts, and the tables its dishes open in the words' restaurants."""
    router, none = Router(shards, np.zeros(0, np.int64), np.zeros(0, np.int64)), np.zeros(0, np.int64)

    def split(batches):
        for pack in packs(batches):
            _, v = pack.before()
            learnt = np.repeat(~pack.held, pack.n)
            w, v = pack.w[learnt], v[learnt]
            for shard, own in _slices(router.of(pack.words, v, v)):
                yield _blob(shard, 0, _rows(pack.words, [v[own], w[own]]))

    def run(batches):
        for shard, rows in _groups(batches):
            words, (v, w, times) = _merged([expand(x, none) for _, x in _of_kind(rows, 0)], 2)
            cells, at = np.unique(v * len(words) + w, return_inverse=True)
            _, owner = np.unique(cells // len(words), return_inverse=True)
            dish = cells % len(words)
            level = Level(owner, np.bincount(at, times, len(cells)).astype(np.int64), np.random.default_rng([seed, shard]))
            n = np.bincount(dish, level.c, len(words))
            near = ((n + 1) / (n.sum() + len(words) + 1))[dish]
            level.sweep(near)
            level.sweep(near)
            q = np.bincount(dish, level.t, len(words))
            yield pa.RecordBatch.from_arrays([pa.array(words[n > 0]), pa.array(n[n > 0].astype(np.int64)), pa.array(q[n > 0].astype(np.int64))], names=["w", "n", "q"])

    sharded = docs.mapInArrow(split, _SHARDED).select("shard", "kind", "blob", "pack").repartitionById(shards, F.col("shard")).sortWithinPartitions("shard")
    return sharded.mapInArrow(run, "w long, n long, q long").groupBy("w").agg(F.sum("n").alias("n"), F.sum("q").alias("q"))


def root_probabilities(words: DataFrame, types: int, seed: int) -> tuple[DataFrame, float]:
    """((w, n, p): the root's probability of each known word, that of the unknown word)."""
    got = words.agg(F.sum("q"), F.count_if(F.expr("q = 1")), F.count_if(F.expr("q = 2"))).first()
    customers, base = got[0] or 0, 1.0 / (types + 1)
    d = float(np.clip(got[1] / (got[1] + 2 * got[2]), 0.05, 0.9)) if got[1] else 0.05
    rng = np.random.default_rng([seed, 1])
    theta = draw_strength(strength_logs(np.array([float(customers)]), np.array([float(types)]), d), rng) if customers else 1.0
    logs = stirling_logs(EXACT_COUNT, d)

    def run(batches):
        own = np.random.default_rng([seed, 2, TaskContext.get().partitionId()])
        for b in batches:
            q = b.column("q").to_numpy()
            s = np.minimum(q, 1)
            many = np.flatnonzero(q >= 2)
            s[many] = seat(q[many], s[many], np.full(len(many), types), np.full(len(many), base), theta, d, logs, own)
            yield b.append_column("s", pa.array(s.astype(np.int64)))

    seated = cut(words.mapInArrow(run, "w long, n long, q long, s long"))
    tables = seated.agg(F.sum("s")).first()[0] or 0
    if customers:
        theta = draw_strength(strength_logs(np.array([float(customers)]), np.array([float(tables)]), d), rng)
    fresh = (theta + d * tables) * base
    p = (F.col("q") - F.lit(d) * F.col("s") + F.lit(float(fresh))) / F.lit(float(customers + theta))
    return seated.select("w", "n", p.alias("p")), fresh / (customers + theta)


def _rare_words(docs: DataFrame, router: Router, frequent: np.ndarray) -> DataFrame:
    """(shard, w): words outside the ``frequent`` ones that a shard's tokens have."""

    def run(batches):
        for pack in packs(batches):
            u, v = pack.before()
            own = np.flatnonzero(~place_of(pack.words, frequent)[1][pack.w])
            shard = router.of(pack.words, u[own], v[own])
            found = np.unique(shard * len(pack.words) + pack.w[own])
            yield pa.RecordBatch.from_arrays([pa.array(found // len(pack.words), pa.int32()), pa.array(pack.words[found % len(pack.words)])], names=["shard", "w"])

    return docs.mapInArrow(run, "shard int, w long").distinct()


_SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, base double, score double, known_score double"


def _scores(docs: DataFrame, rare: DataFrame, router: Router, frequent: pa.Table, unknown: float, seed: int) -> DataFrame:
    """Sums per text.  A pack's texts are numbered; shards give back sums for the numbers of each pack."""
    keys, known, chance = (frequent.column(c).to_numpy() for c in ("w", "n", "p"))

    def split(batches):
        name = TaskContext.get().partitionId() << 33
        for pack in packs(batches):
            u, v = pack.before()
            doc = np.repeat(np.arange(len(pack.n)), pack.n)
            texts = pa.record_batch({"doc_id": pack.ids, "held_out": pa.array(pack.held), "n_tokens": pa.array(pack.n)})
            out = pa.BufferOutputStream()
            with pa.ipc.new_stream(out, texts.schema) as to:
                to.write_batch(texts)
            # the pack's texts go to any shard, and through it
            yield _blob(name % router.shards, 1, out.getvalue().to_pybytes(), name)
            for shard, own in _slices(router.of(pack.words, u, v)):
                mine, local = np.unique(doc[own], return_inverse=True)
                blob = _rows(pack.words, [v[own], u[own], pack.w[own]], local, keys)
                head = squeeze(np.zeros(0, np.int64), [mine, pack.held[mine].astype(np.int64)], keys)
                yield _blob(shard, 2, len(head).to_bytes(8, "little") + head + blob, name)
            name += len(pack.n)

    def partial(shard, rows):
        blobs = _of_kind(rows, 2)
        if not blobs:
            return
        texts, read, base = [], [], 0
        for _, x in blobs:
            cut_at = 8 + int.from_bytes(x[:8], "little")
            texts.append(expand(x[8:cut_at], keys)[1])
            words, columns = expand(x[cut_at:], keys)
            columns[3] = columns[3].astype(np.int64) + base
            base += len(texts[-1][0])
            read.append((words, columns))
        words, (v, u, w, local, times) = _merged(read, 3)
        del read
        n, p = np.zeros(len(words)), np.full(len(words), unknown)
        need = pa.Table.from_batches(rows).filter(pc.field("kind") == 0)
        for k, c, x in ((keys, known, chance), tuple(need.column(name).to_numpy() for name in ("w", "n", "p"))):
            at, hit = place_of(k, words)
            n[at[hit]], p[at[hit]] = c[hit], x[hit]
        held = np.concatenate([h for _, h in texts]).astype(bool)
        logs = np.log10(Shard(u, v, w, np.where(held[local], 0, times), p, [seed, 3, shard]).probabilities()) * times
        seen = n[w] > 0
        sums = [np.bincount(local, x, base) for x in (times * seen, np.log10(n[w] + 1) * times, logs, np.where(seen, 0.0, logs))]
        at = 0
        for (name, _), (mine, _) in zip(blobs, texts, strict=True):
            k, b, x, lost = (c[at : at + len(mine)] for c in sums)
            at += len(mine)
            yield _blob(0, 2, squeeze(np.zeros(0, np.int64), [mine, k.astype(np.int64), b, x.astype(np.float32), lost.astype(np.float32)], keys), name)

    def run(batches):
        for shard, rows in _groups(batches):
            for name, x in _of_kind(rows, 1):
                yield _blob(0, 1, x, name)
            yield from partial(shard, rows)

    def together(batches):
        for _, rows in _groups(batches, "pack"):
            (_, texts), parts = _of_kind(rows, 1)[0], _of_kind(rows, 2)
            texts = pa.ipc.open_stream(texts).read_all().combine_chunks()
            sums = np.zeros((4, texts.num_rows))
            for _, x in parts:
                mine, *columns = expand(x, keys)[1]
                for total, c in zip(sums, columns, strict=True):
                    total[mine] += c
            columns = [*[texts.column(c).combine_chunks() for c in texts.column_names], sums[0].astype(np.int64), sums[1], sums[2], sums[2] - sums[3]]
            yield pa.RecordBatch.from_arrays([pa.array(c) if isinstance(c, np.ndarray) else c for c in columns], names=[x.split()[0] for x in _SCORES.split(", ")])

    needed = rare.select("shard", F.lit(0).alias("kind"), F.lit(None).cast("binary").alias("blob"), F.lit(0).cast("long").alias("pack"), "w", "p", "n")
    both = docs.mapInArrow(split, _SHARDED).unionByName(needed).repartitionById(router.shards, F.col("shard")).sortWithinPartitions("shard")
    found = both.mapInArrow(run, _SHARDED).select("kind", "blob", "pack")
    return found.repartition("pack").sortWithinPartitions("pack").mapInArrow(together, _SCORES)


def score_documents(docs: DataFrame, local: int = LOCAL_WORDS, seed: int = 5, shards: int | None = None) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, known_score) per document.

    ``known_score`` is the part of ``score`` from words of the training texts.
    Null text is empty: one end token.  Rows without id are learnt from.  A
    repeated row is learnt from and scored each time.  Without training rows
    every token is unknown.  Extra columns are ignored.  Reruns agree.
    """
    docs = docs.select("doc_id", "text")
    if shards is None:
        # words have six bytes or so; the number only sets the size of the shards
        shards = int((docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0) / 6 // SHARD_TOKENS) + 1
    words = cut(word_table(docs, shards, seed))
    release(docs.sparkSession)
    got = words.agg(F.sum("n"), F.count(F.lit(1))).first()
    tokens, types = got[0] or 0, got[1]
    split = words.filter(F.col("n") > TREE_TOKENS).orderBy(F.desc("n"), "w").limit(SPLIT_WORDS).select("w", F.ceil(F.col("n") / TREE_TOKENS).alias("k")).toArrow()
    router = Router(shards, split.column("w").to_numpy(), split.column("k").to_numpy())
    known, unknown = root_probabilities(words, types, seed)
    frequent = known.orderBy(F.desc("n"), "w").limit(local).toArrow().sort_by("w")
    rare = _rare_words(docs, router, frequent.column("w").to_numpy()).join(known, "w")
    done = cut(_scores(docs, rare, router, frequent, unknown, seed))
    drop(docs.sparkSession, words, known)
    release(docs.sparkSession)
    floor = F.lit(float(np.log10(tokens + types + 1)))
    return done.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(tokens).cast("long").alias("train_tokens"), (F.col("base") - F.col("n_tokens") * floor).alias("base_score"), "score", "known_score")


def perplexity(scores: DataFrame) -> DataFrame:
    """(held_out, n_docs, tokens, known_tokens, perplexity, known_perplexity, base_perplexity): ten to the mean negative log."""
    total = {"tokens": "n_tokens", "known_tokens": "n_known", "s": "score", "k": "known_score", "b": "base_score"}
    by = scores.groupBy("held_out").agg(F.count(F.lit(1)).alias("n_docs"), *[F.sum(c).alias(name) for name, c in total.items()])
    power = lambda c, n: F.pow(F.lit(10.0), -F.col(c) / F.nullif(F.col(n), F.lit(0)))
    return by.select("held_out", "n_docs", "tokens", "known_tokens", power("s", "tokens").alias("perplexity"), power("k", "known_tokens").alias("known_perplexity"), power("b", "tokens").alias("base_perplexity"))
