"""Pair support over event streams (an extension beyond the batch methods).

A basket is (user, window).  Screening new batches by earlier survivors would
be unsound: an item rejected so far may pass later.  So all counts are kept and
the threshold is applied on reading.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.functions import pairs_of


def baskets_of(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str | None = "10 minutes") -> DataFrame:
    """(user_id, window, items) per tumbling or sliding window; late rows beyond the watermark go."""
    df = events.withColumn("ts", F.col("ts").cast("timestamp"))
    df = df.withWatermark("ts", late) if late and events.isStreaming else df
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return df.groupBy(w.alias("window"), "user_id").agg(F.collect_set("event_type").alias("items"))


def session_baskets(events: DataFrame, gap: str = "30 minutes", late: str | None = "10 minutes") -> DataFrame:
    df = events.withColumn("ts", F.col("ts").cast("timestamp"))
    df = df.withWatermark("ts", late) if late and events.isStreaming else df
    return df.groupBy(F.session_window("ts", gap).alias("window"), "user_id").agg(F.collect_set("event_type").alias("items"))


def without_repeats(events: DataFrame, keys: tuple[str, ...] = ("event_id",), late: str = "10 minutes") -> DataFrame:
    """Events delivered again within the watermark go (state is kept that long only); all repeats in a batch."""
    df = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return df.withWatermark("ts", late).dropDuplicatesWithinWatermark(list(keys)) if events.isStreaming else df.dropDuplicates(list(keys))


def pair_rows(baskets: DataFrame) -> DataFrame:
    return baskets.select("window", "user_id", F.explode(pairs_of(F.col("items"))).alias("pair")).select("window", "user_id", "pair.*")


def stream_pair_support(events: DataFrame, table: str, size: str = "1 hour", late: str = "10 minutes", checkpoint: str | None = None):
    """Write finished windows' pair counts to ``table`` (append); call ``.awaitTermination`` or ``processAllAvailable``."""
    rows = pair_rows(baskets_of(events, size, None, late))

    def merge(batch: DataFrame, epoch: int) -> None:
        counts = batch.groupBy("window", "item_1", "item_2").agg(F.count(F.lit(1)).alias("support"))
        # a replayed epoch overwrites its own folder, so a retry does not count twice
        counts.write.mode("overwrite").parquet(f"{table}/epoch={epoch}")

    writer = rows.writeStream.outputMode("append").foreachBatch(merge)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def read_pair_support(spark, table: str, at_least: int) -> DataFrame:
    """All counts so far, threshold applied last."""
    return spark.read.parquet(table).groupBy("item_1", "item_2").agg(F.sum("support").alias("support")).filter(F.col("support") >= at_least)
