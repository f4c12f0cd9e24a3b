"""Line dedup by overlapping three-line windows.

Lines that are not blank are hashed in windows of three consecutive ones.  A
window that occurs more than once anywhere keeps its first occurrence (least
doc_id, then position); each later occurrence covers its three lines, covers are
merged, and covered lines go.  Blank lines stay where they are.

A document is a pair of doc_id and text: rows of one doc_id with different texts
are different documents, in the order of the texts' hashes; rows that repeat both
are one document given twice.  A missing doc_id comes before all others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternmine.llm.util import cut, join_hot

WIDTH = 3
_BLANK = " \t\r"


def _lines(text):
    return F.split(text, "\n", -1)


def _content(lines):
    """(index of the line, trimmed line) of the lines that are not blank."""
    return F.filter(F.transform(lines, lambda x, i: F.struct(i.alias("i"), F.btrim(x, F.lit(_BLANK)).alias("t"))), lambda s: s["t"] != "")


def _text_key() -> Column:
    return F.xxhash64("text").alias("rk")


def windows(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, rk, pos, k1, k2): two independent hashes of the window that starts at content line ``pos``."""
    content = docs.select("doc_id", _text_key(), _content(_lines(F.col("text"))).alias("c")).filter(F.size("c") >= width)

    def at(i):
        parts = [F.col("c")[i + F.lit(k)]["t"] for k in range(width)]
        return F.struct(i.alias("pos"), F.xxhash64(*parts).alias("k1"), F.xxhash64(F.lit(1), *parts[::-1]).alias("k2"))

    found = F.transform(F.sequence(F.lit(0), F.size("c") - F.lit(width)), at)
    return content.select("doc_id", "rk", F.explode(found).alias("w")).select("doc_id", "rk", "w.*")


def repeated(found: DataFrame) -> DataFrame:
    """Windows with more than one occurrence: their number and the first occurrence."""
    grouped = found.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("doc_id", "rk", "pos")).alias("first"))
    return grouped.filter(F.col("n") > 1)


def _covered(docs: DataFrame, width: int) -> DataFrame:
    """All columns of ``docs`` and ``__starts``: content lines where a later occurrence begins, or null."""
    found = cut(windows(docs.select("doc_id", "text"), width))
    later = join_hot(found, repeated(found), ["k1", "k2"], "n").filter(F.col("first").isNotNull() & (F.struct("doc_id", "rk", "pos") > F.col("first")))
    covers = later.groupBy(F.col("doc_id").alias("__id"), F.col("rk").alias("__rk")).agg(F.collect_set("pos").alias("__starts"))
    # the covers are the small side: hashed, so that texts are neither sorted nor held
    same = F.col("doc_id").eqNullSafe(F.col("__id")) & (F.xxhash64("text") == F.col("__rk"))
    return docs.join(covers.hint("shuffle_hash"), same, "left").drop("__id", "__rk")


def _with_cover(df: DataFrame, width: int, wanted: Column) -> DataFrame:
    """Adds lines, indexes of content lines and covered content lines, where ``wanted``.

    Each is a projection of its own and used more than once by the next, so that
    none is evaluated again for each element of another.
    """
    df = df.withColumn("__lines", F.when(wanted, _lines(F.col("text"))))
    df = df.withColumn("__at", F.transform(_content(F.col("__lines")), lambda s: s["i"]))
    cover = F.array_distinct(F.flatten(F.transform("__starts", lambda s: F.array(*[s + F.lit(k) for k in range(width)]))))
    return df.withColumn("__cover", cover)


def _left() -> Column:
    gone = F.transform("__cover", lambda j: F.get("__at", j))
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size("__lines") - F.lit(1)), gone), lambda i: F.get("__lines", i))
    text = F.when(F.size("__cover") == F.size("__at"), F.lit("")).otherwise(F.array_join(kept, "\n"))
    return F.when(F.col("__starts").isNull(), F.col("text")).otherwise(text)


def line_dedup(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, n_lines, n_removed, text): content lines, how many went, and the text that is left.

    Null text stays null and has no lines; texts of fewer than three content
    lines have no window and stay.  Extra columns are ignored; an empty table
    gives no rows.
    """
    rows = _with_cover(_covered(docs.select("doc_id", "text"), width), width, F.col("text").isNotNull())
    n_lines = F.coalesce(F.when(F.col("text").isNotNull(), F.size("__at")), F.lit(0)).cast("long")
    n_removed = F.when(F.col("__starts").isNull(), F.lit(0)).otherwise(F.size("__cover")).cast("long")
    return rows.select("doc_id", n_lines.alias("n_lines"), n_removed.alias("n_removed"), _left().alias("text"))


def dedup_documents(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """All columns of ``docs`` with the deduplicated text; documents of which nothing is left go."""
    rows = _with_cover(_covered(docs, width), width, F.col("__starts").isNotNull())
    rows = rows.filter(F.col("__starts").isNull() | (F.size("__cover") < F.size("__at")))
    out = rows.withColumn("text", _left())
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast("long"))
    return out.select(*docs.columns)


SQL = r"""
WITH e AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS i FROM documents),
nb AS (SELECT doc_id, i, trim(line, ' ' || chr(9) || chr(13)) AS t, row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS j FROM e WHERE trim(line, ' ' || chr(9) || chr(13)) <> ''),
w AS (SELECT doc_id, j, t AS a, lead(t) OVER o AS b, lead(t, 2) OVER o AS c FROM nb WINDOW o AS (PARTITION BY doc_id ORDER BY j)),
l AS (SELECT doc_id, j FROM (SELECT doc_id, j, row_number() OVER (PARTITION BY a, b, c ORDER BY doc_id, j) AS n FROM w WHERE c IS NOT NULL) WHERE n > 1),
cov AS (SELECT DISTINCT doc_id, j + k AS j FROM l, (SELECT unnest([0, 1, 2]) AS k)),
r AS (SELECT nb.doc_id, nb.i FROM nb JOIN cov USING (doc_id, j)),
cnt AS (SELECT doc_id, count(*) AS n FROM nb GROUP BY 1), rc AS (SELECT doc_id, count(*) AS n FROM r GROUP BY 1),
k AS (SELECT e.doc_id, string_agg(e.line, chr(10) ORDER BY e.i) AS text FROM e WHERE NOT EXISTS (SELECT 1 FROM r WHERE r.doc_id = e.doc_id AND r.i = e.i) GROUP BY 1)
SELECT d.doc_id, coalesce(cnt.n, 0)::BIGINT AS n_lines, coalesce(rc.n, 0)::BIGINT AS n_removed,
CASE WHEN rc.n IS NULL THEN d.text WHEN rc.n = cnt.n THEN '' ELSE k.text END AS text
FROM documents d LEFT JOIN cnt USING (doc_id) LEFT JOIN rc USING (doc_id) LEFT JOIN k USING (doc_id)
"""
