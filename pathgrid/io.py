"""Sources and sinks with explicit schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPLOAD = "walk_id long, ts timestamp, emitter string, rss_c long, props string, _corrupt_record string"


def read_uploads(spark: SparkSession, path: str, kind: str = "json") -> tuple[DataFrame, DataFrame]:
    """Small client records; broken ones are kept apart, not lost. Returns good rows and the broken records."""
    reader = spark.read.schema(UPLOAD).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record")
    rows = reader.json(path) if kind == "json" else reader.option("header", True).csv(path)
    rows = rows.cache()
    return rows.where(F.col("_corrupt_record").isNull()).drop("_corrupt_record"), rows.where(F.col("_corrupt_record").isNotNull()).select("_corrupt_record")


def write_by_building(df: DataFrame, path: str, buckets: int = 4096, sort: tuple[str, ...] = ("walk_id",), mode: str = "overwrite") -> None:
    """Parquet partitioned by a hash of the building and sorted, so a reader prunes to one building's files."""
    bucketed = df.withColumn("building_bucket", F.pmod(F.xxhash64("building_id"), F.lit(buckets)).cast("int"))
    bucketed.repartition("building_bucket").sortWithinPartitions("building_bucket", "building_id", *sort).write.mode(mode).partitionBy("building_bucket").parquet(path)


def read_building(spark: SparkSession, path: str, building_id: int, buckets: int = 4096) -> DataFrame:
    bucket = spark.range(1).select(F.pmod(F.xxhash64(F.lit(building_id).cast("int")), F.lit(buckets)).cast("int")).first()[0]
    return spark.read.parquet(path).where((F.col("building_bucket") == bucket) & (F.col("building_id") == building_id))


def write_bucketed(df: DataFrame, name: str, buckets: int = 16, key: str = "walk_id") -> None:
    """A bucketed table: later joins on the key need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def copy_as(df: DataFrame, path: str, kind: str) -> None:
    """CSV, JSON, ORC, text (JSON lines) or Parquet."""
    if kind == "text":
        df.select(F.to_json(F.struct("*")).alias("value")).write.mode("overwrite").text(path)
    else:
        df.write.mode("overwrite").option("header", True).format(kind).save(path)
