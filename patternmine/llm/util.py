"""Shared pieces: cutting lineage in the shared folder, and joins that survive hot keys."""

from __future__ import annotations

import gc
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: keys that are joined by broadcast because they are the most frequent ones; the bound of such a table
HOT_KEYS = 1000
#: folders written by ``cut`` in this driver that have not been deleted
_written: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; a temporary one only in local mode."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    found = "file://" + tempfile.mkdtemp(prefix="shared-")
    spark.conf.set("spark.checkpoint.dir", found)
    return found


@contextmanager
def _shuffles_freed(spark: SparkSession):
    """Shuffle files of the executions inside are deleted as each ends (a run-time setting, put back after)."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, "false") if spark.conf.isModifiable(name) else "true"
    if before != "true":
        spark.conf.set(name, "true")
    try:
        yield
    finally:
        if before != "true":
            spark.conf.set(name, before)


def cut(df: DataFrame, partitions: int | None = None) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read again: lineage ends here.

    A lost executor costs only a re-read.  The shuffle files of the write go when
    it is done, the table's when it is dropped or the session's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    schema = df.schema
    with _shuffles_freed(spark):
        (df.coalesce(partitions) if partitions else df).write.parquet(path)
    _written.append(path)
    jvm = spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)
    return spark.read.schema(schema).parquet(path)


def cut_counting(df: DataFrame, which: Column) -> tuple[DataFrame, int]:
    """``cut``, and how many rows are as ``which`` says, counted while they are written."""
    seen = Observation()
    return cut(df.observe(seen, F.count_if(which).alias("n"))), seen.get.get("n") or 0


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def _delete(spark: SparkSession, path: str) -> None:
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def drop(spark: SparkSession, *frames: DataFrame) -> None:
    """Delete the files of tables made by ``cut`` that no later plan reads."""
    for df in frames:
        for f in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
            _delete(spark, f)


def tables_so_far() -> int:
    return len(_written)


def drop_all_but_last(spark: SparkSession, since: int) -> None:
    """Delete all tables that ``cut`` wrote after the mark ``since``, except the newest one."""
    for path in _written[since:-1]:
        _delete(spark, path)
    del _written[since:-1]


def row_key(df: DataFrame, seed: int = 0) -> Column:
    """A hash of all columns that can be hashed, so that rows with one doc_id are told apart.

    Rows that agree in all of them are interchangeable.
    """
    kinds = {c for c, t in df.dtypes if "map<" not in t and "variant" not in t}
    return F.xxhash64(F.lit(seed), *[F.col(f"`{c}`") for c in df.columns if c in kinds])


def join_hot(left: DataFrame, right: DataFrame, keys: list[str], weight: str, hot: int = HOT_KEYS) -> DataFrame:
    """Left join to a table with one row per key, where a key may hold a large part of ``left``.

    ``right[weight]`` says how many left rows a key has.  The ``hot`` heaviest
    keys (so many rows at most, whatever the data) are joined by broadcast; the
    rest by a shuffled join in which hot rows get a spread key that matches
    nothing.  No task gets more than its share, no row is left out.
    """
    payload = [c for c in right.columns if c not in keys and c != weight]
    packed = right.select(*keys, weight, F.struct(*payload).alias("__hit"))
    top = packed.orderBy(F.desc(weight), *keys).limit(hot).select(*keys, F.col("__hit").alias("__top"))
    one = left.join(F.broadcast(top), keys, "left")
    spread = F.xxhash64(*[F.col(c) for c in left.columns])
    kinds = dict(left.dtypes)
    two = one.withColumn("__cold", F.col("__top").isNull())
    for k in keys:
        two = two.withColumn(f"__k_{k}", F.when(F.col("__cold"), F.col(k)).otherwise(spread.cast(kinds[k])))
    cold = packed.select(*[F.col(k).alias(f"__k_{k}") for k in keys], F.lit(True).alias("__cold"), "__hit")
    out = two.join(cold, [*[f"__k_{k}" for k in keys], "__cold"], "left")
    hit = F.coalesce(F.col("__top"), F.col("__hit"))
    return out.select(*left.columns, *[hit[c].alias(c) for c in payload])


def words_of(text, lower: bool = False):
    """Words between ASCII white space (space and 0x09 to 0x0D) as an array column."""
    space = " \t\n\x0b\x0c\r"
    t = F.btrim(F.coalesce(F.lower(text) if lower else text, F.lit("")), F.lit(space))
    return F.when(t == "", F.array().cast("array<string>")).otherwise(F.split(t, "[\\x20\\x09-\\x0D]+"))


def ascii_lower(text):
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
