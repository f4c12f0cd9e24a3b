"""Language ID by fusing evidence in one posterior.

Text gives a likelihood per language from byte trigrams; a declared language and
an address suffix count through how often they agree; the host gives a prior,
smoothed towards its suffix and that towards all documents.  All tables are made
by grouped aggregation.  "und" (no language) is one of the classes, with a flat
text model.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.llm.flat import Flat, pieces
from patternmine.llm.util import cut, join_hot

#: trigram hash buckets and languages of one block: together they bound what is sent to workers at once (4 MB)
BUCKETS = 1 << 14
BLOCK_LANGUAGES = 64
NONE = "und"
#: weight of a trigram (they overlap), trust in a declared language, pull of the level above
TEMPER = 1 / 3
DECLARED_RIGHT = 0.9
SUFFIX_RIGHT = 0.6
PULL = 20.0
NONE_PRIOR = 0.01
REJECT_BELOW = 0.6

_FOLD = np.arange(256, dtype=np.int64)
_FOLD[65:91] += 32
_FOLD[[9, 10, 11, 12, 13]] = 32
_FOLD[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = 1
_FOLD[48:58] = 2


def trigrams(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bucket of each trigram, ranges per text) over lower-cased bytes; digits and signs are one byte each."""
    f = Flat(texts)
    b, o = _FOLD[f.bytes], f.offsets
    n = np.maximum(np.diff(o) - 2, 0)
    ranges = np.concatenate([np.zeros(1, np.int64), np.cumsum(n)])
    at = np.arange(int(ranges[-1])) + np.repeat(o[:-1] - ranges[:-1], n)
    if not len(at):
        return np.zeros(0, np.int64), ranges
    code = (b[at] << 16) | (b[at + 1] << 8) | b[at + 2]
    return (code * 0x9E3779B1 >> 7) & (BUCKETS - 1), ranges


class TextModel:
    """log P(bucket | language) with add-half smoothing, "und" flat.

    Languages are held in blocks of ``BLOCK_LANGUAGES``, in the order of their names; "und" is the last class.
    """

    def __init__(self, languages: list[str], blocks: list[np.ndarray]):
        self.languages = [*languages, NONE]
        self.blocks = [np.vstack([np.log((c + 0.5) / (c.sum() + 0.5 * BUCKETS)) for c in counts]).astype(np.float32) for counts in blocks]

    def likelihoods(self, texts: pa.Array) -> np.ndarray:
        """(texts, languages): tempered log likelihoods, all blocks and "und"."""
        n = np.maximum(np.diff(Flat(texts).offsets) - 2, 0)
        return np.hstack([*[block_likelihoods(b, texts) for b in self.blocks], none_likelihood(n)[:, None]])


def block_likelihoods(table: np.ndarray, texts: pa.Array) -> np.ndarray:
    buckets, ranges = trigrams(texts)
    out = np.zeros((len(ranges) - 1, len(table)))
    for k, row in enumerate(table):
        total = np.concatenate([np.zeros(1), np.cumsum(row[buckets], dtype=np.float64)])
        out[:, k] = total[ranges[1:]] - total[ranges[:-1]]
    return out * TEMPER


def none_likelihood(n_trigrams: np.ndarray) -> np.ndarray:
    return n_trigrams * np.float64(np.float32(-np.log(BUCKETS))) * TEMPER


def train(docs: DataFrame) -> TextModel:
    """Trigram counts by declared language over all whole texts (columns text, declared).

    Every declared language has a class.  One job counts one block of languages,
    so the driver receives a block's counts at a time, whatever their number.
    """
    known = docs.filter(F.col("declared").isNotNull() & (F.col("declared") != NONE))
    languages = sorted(r["declared"] for r in known.select("declared").distinct().collect())
    blocks = [_count(known, languages[i : i + BLOCK_LANGUAGES], len(languages) > BLOCK_LANGUAGES) for i in range(0, len(languages), BLOCK_LANGUAGES)]
    return TextModel(languages, blocks)


def _count(known: DataFrame, languages: list[str], some: bool) -> np.ndarray:
    place = {x: i for i, x in enumerate(languages)}
    if some:
        known = known.filter(F.col("declared").between(languages[0], languages[-1]))

    def run(batches):
        counts = np.zeros((len(languages), BUCKETS), np.int64)
        for batch in batches:
            for part in pieces(batch, "text", 2_000_000):
                buckets, ranges = trigrams(part.column(0))
                own = np.array([place.get(x, -1) for x in part.column(1).to_pylist()])
                label = np.repeat(own, np.diff(ranges))
                fit = label >= 0
                counts += np.bincount(label[fit] * BUCKETS + buckets[fit], minlength=counts.size).reshape(counts.shape)
        where = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(where, pa.int64()), pa.array(counts.ravel()[where])], names=["cell", "n"])

    counts = np.zeros(len(languages) * BUCKETS)
    rows = known.select("text", "declared").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n"))
    table = rows.toArrow()
    counts[table.column("cell").to_numpy()] = table.column("n").to_numpy()
    return counts.reshape(-1, BUCKETS)


_EVIDENCE = "doc_id long, rk long, declared string, suffix string, host string"


def _scored(docs: DataFrame, model: TextModel) -> DataFrame:
    """Log likelihoods of all classes per row, best class of the text alone, number of trigrams.

    Each block of languages is a pass of its own that adds to the row; the text goes with the last.
    """
    plain = ["doc_id", "rk", "declared", "suffix", "host"]
    if not model.blocks:
        blocks = [np.zeros((0, BUCKETS), np.float32)]
    else:
        blocks = model.blocks
    df = docs.withColumn("doc_id", F.col("doc_id").cast("long"))
    for k, table in enumerate(blocks):
        last = k == len(blocks) - 1

        def run(batches, table=table, last=last, first=k == 0):
            for batch in batches:
                for part in pieces(batch, "text", 2_000_000):
                    texts = part.column("text")
                    logs = block_likelihoods(table, texts)
                    if not first:
                        logs = np.hstack([part.column("logs").flatten().to_numpy().reshape(len(logs), -1), logs])
                    columns = {c: part.column(c) for c in plain}
                    if last:
                        n = np.maximum(np.diff(Flat(texts).offsets) - 2, 0)
                        logs = np.hstack([logs, none_likelihood(n)[:, None]])
                        columns |= {"best": pa.array(logs.argmax(1), pa.int32()), "n_trigrams": pa.array(n, pa.int64())}
                    else:
                        columns["text"] = texts
                    columns["logs"] = pa.ListArray.from_arrays(pa.array(np.arange(len(logs) + 1) * logs.shape[1], pa.int32()), pa.array(logs.ravel()))
                    yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

        df = df.mapInArrow(run, _EVIDENCE + (", best int, n_trigrams long" if last else ", text string") + ", logs array<double>")
        if not last and k % 4 == 3:
            df = cut(df)
    key = lambda c: F.coalesce(F.concat(F.lit("="), F.col(c)), F.lit(""))
    return cut(df.withColumn("skey", key("suffix")).withColumn("hkey", key("host")))


def host_tallies(scored: DataFrame) -> tuple[DataFrame, dict[int, int]]:
    """Decisions by text alone: per (hkey, skey) with those of the suffix, as sparse lists, and over all rows.

    ``n``, ``classes``, ``counts`` are the host's, those with ``s`` in front the suffix's.
    """
    counted = scored.groupBy("hkey", "skey", "best").agg(F.count(F.lit(1)).alias("c"))

    def lists(df, keys, name):
        packed = F.array_sort(F.collect_list(F.struct("best", "c")))
        df = df.groupBy(*keys).agg(F.sum("c").alias(f"{name}n"), packed.alias("__l"))
        return df.select(*keys, f"{name}n", F.col("__l.best").alias(f"{name}classes"), F.col("__l.c").alias(f"{name}counts"))

    suffixes = lists(counted.groupBy("skey", "best").agg(F.sum("c").alias("c")), ["skey"], "s").withColumn("__w", F.col("sn"))
    everything = {r["best"]: r["c"] for r in counted.groupBy("best").agg(F.sum("c").alias("c")).collect()}
    return join_hot(lists(counted, ["hkey", "skey"], ""), suffixes, ["skey"], "__w"), everything


def smoothed(counts: np.ndarray, total: np.ndarray, parent: np.ndarray) -> np.ndarray:
    """Counts pulled towards the level above."""
    return (counts + PULL * parent) / (total[:, None] + PULL)


def _fuse(scored: DataFrame, model: TextModel) -> DataFrame:
    hosts, everything = host_tallies(scored)
    names = model.languages
    k = len(names)
    place = {x: i for i, x in reversed(list(enumerate(names)))}
    base = np.append(np.full(k - 1, (1 - NONE_PRIOR) / max(1, k - 1)), NONE_PRIOR)
    whole = np.array([everything.get(i, 0) for i in range(k)], float)
    whole = smoothed(whole[None], whole[None].sum(1), base)

    def dense(part, name):
        lists = part.column(f"{name}classes")
        out = np.zeros((part.num_rows, k))
        rows = np.repeat(np.arange(part.num_rows), pc.list_value_length(lists).to_numpy())
        out[rows, lists.flatten().to_numpy()] = part.column(f"{name}counts").flatten().to_numpy()
        return smoothed(out, part.column(f"{name}n").to_numpy().astype(float), dense(part, "s") if not name else whole)

    def agreement(column, right):
        said = np.array([place.get(x, -1) for x in column.to_pylist()], np.int64)
        out = np.zeros((len(said), k))
        out[said >= 0] = np.log((1 - right) / max(1, k - 1)) if k > 1 else 0.0
        out[np.flatnonzero(said >= 0), said[said >= 0]] = np.log(right)
        return out

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, max(1, 500_000 // k)):
                part = batch.slice(at, max(1, 500_000 // k))
                total = part.column("logs").flatten().to_numpy().reshape(-1, k) + np.log(dense(part, ""))
                total = total + agreement(part.column("declared"), DECLARED_RIGHT) + agreement(part.column("suffix"), SUFFIX_RIGHT)
                best = total.argmax(1)
                confidence = 1 / np.exp(total - total.max(1, keepdims=True)).sum(1)
                accepted = (best != k - 1) & (confidence >= REJECT_BELOW)
                named = lambda at: pa.array([names[i] for i in at], pa.string())
                arrays = [part.column("doc_id"), part.column("rk"), named(best), pa.array(confidence), pa.array(accepted), named(part.column("best").to_pylist()), part.column("n_trigrams")]
                yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "rk", "language", "confidence", "accepted", "text_language", "n_trigrams"])

    joined = join_hot(scored, hosts.withColumn("__w", F.col("n")), ["hkey", "skey"], "__w")
    joined = joined.select("doc_id", "rk", "declared", "suffix", "best", "n_trigrams", "logs", "n", "classes", "counts", "sn", "sclasses", "scounts")
    return joined.mapInArrow(run, "doc_id long, rk long, language string, confidence double, accepted boolean, text_language string, n_trigrams long")


def identify(docs: DataFrame, model: TextModel | None = None) -> DataFrame:
    """(doc_id, language, confidence, accepted, text_language, n_trigrams) for rows of (doc_id, text, declared, suffix, host).

    ``declared``, ``suffix`` (as a language) and ``host`` may be null, which is
    no evidence; so is a language that the model does not have.  Null or very
    short text leaves the decision to the other evidence.  Rows that "und" wins,
    or whose winner has less than ``REJECT_BELOW``, are not accepted.  Each row
    is decided for itself, repeated rows and ids too; ties go to the first
    language by name, "und" last; extra columns are ignored; an empty table
    gives no rows.
    """
    return _decided(docs.withColumn("rk", F.lit(0).cast("long")), model).drop("rk")


def _decided(docs: DataFrame, model: TextModel | None = None) -> DataFrame:
    docs = docs.select("doc_id", "rk", "text", "declared", "suffix", "host")
    model = model or train(docs)
    return _fuse(_scored(docs, model), model)


def _document_columns():
    return ["doc_id", "text", F.col("lang").alias("declared"), F.lit(None).cast("string").alias("suffix"), F.col("source").alias("host")]


def document_evidence(docs: DataFrame) -> DataFrame:
    """Documents: the stored language as the declared one, the source as the host."""
    return docs.select(*_document_columns())


#: fixed values: what a country suffix or a path segment says
SUFFIX_LANGUAGE = {"de": "de", "at": "de", "fr": "fr", "es": "es", "mx": "es", "uk": "en", "us": "en", "en": "en"}


def page_evidence(pages: DataFrame) -> DataFrame:
    """Pages: text between tags, the markup's language, the address's suffix or first path segment, the host.

    A null ``html`` is a null text without a declared language; a null or
    unreadable ``url`` gives neither host nor suffix.
    """
    said = F.lower(F.regexp_extract("html", r"<html[^>]*\blang\s*=\s*[\"']?([A-Za-z]{2})", 1))
    host = F.lower(F.regexp_extract("url", r"^[a-z]+://([^/:?#]+)", 1))
    places = F.create_map(*[F.lit(x) for kv in SUFFIX_LANGUAGE.items() for x in kv])
    suffix, segment = F.regexp_extract(host, r"\.([a-z]+)$", 1), F.lower(F.regexp_extract("url", r"^[a-z]+://[^/]+/([A-Za-z]{2})(?:/|$)", 1))
    bare = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1\s*>", " "), r"(?s)<[^>]*>", " ")
    empty = lambda c: F.when(c != "", c)
    return pages.select(F.col("page_id").alias("doc_id"), bare.alias("text"), empty(said).alias("declared"), F.coalesce(places[suffix], places[segment]).alias("suffix"), empty(host).alias("host"))


def accepted_documents(docs: DataFrame) -> DataFrame:
    """Rows of ``docs`` that are accepted, unchanged.

    A row is found again by its id, text, language and source, which decide; so
    rows that share an id are kept or dropped one by one.
    """
    key = F.xxhash64("text", "lang", "source")
    found = _decided(docs.select(*_document_columns(), key.alias("rk")))
    gone = found.filter(~F.col("accepted")).select(F.col("doc_id").alias("__id"), F.col("rk").alias("__rk")).distinct()
    return docs.join(gone.hint("shuffle_hash"), F.col("doc_id").cast("long").eqNullSafe(F.col("__id")) & (key == F.col("__rk")), "left_anti")
