"""Event streams from Parquet files, run to their end with availableNow."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from outerskew.sources.tables import fresh_dir, load, remove_dir


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """events as a stream of Parquet files; watermarks need instants, so ts is cast to timestamp."""
    schema = load(spark, sf_dir, "events").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def late_stream(spark: SparkSession, sf_dir: str, *order: str) -> DataFrame:
    """events as a file for each condition, one a trigger in this order, so that later files' rows come behind the others'."""
    at = fresh_dir(spark, "late-events")
    rows = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for k, own in enumerate(order):
        rows.filter(own).coalesce(1).write.parquet(f"{at}/{k}")
    return spark.readStream.schema(rows.schema).option("recursiveFileLookup", True).option("maxFilesPerTrigger", 1).parquet(at)


def to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All output of a stream over the files that are there now, from a Parquet sink in the shared folder."""
    spark = stream.sparkSession
    out, log = fresh_dir(spark, "stream"), fresh_dir(spark, "stream-log")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", log).trigger(availableNow=True).start()
    else:
        q = stream.writeStream.outputMode(mode).foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).option("checkpointLocation", log).trigger(availableNow=True).start()
    q.awaitTermination()
    remove_dir(spark, log)  # the rows in out stay: the caller reads them
    return spark.read.schema(stream.schema).parquet(out)


def windowed_counts(events: DataFrame, window: Column, *by: str, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(window.alias("w"), *by).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def running_probes(events: DataFrame, key: str) -> DataFrame:
    """Probes of each key so far; at the end of the stream R keys without one are the unmatched ones."""
    return events.groupBy(key).agg(F.count("*").alias("probes"))
