"""Reading and writing: tables, readings in several formats, models and routes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

READING = "rid bigint, user bigint, ts timestamp_ntz, lat double, lng double"


def load_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_readings(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = READING) -> DataFrame:
    """Readings from parquet, csv (with header) or json lines, with an explicit schema; bad csv and json rows are dropped."""
    reader = spark.read.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True).option("mode", "DROPMALFORMED")
    elif fmt == "json":
        reader = reader.option("mode", "DROPMALFORMED")
    return reader.format(fmt).load(path)


def read_segments_json(spark: SparkSession, path: str) -> DataFrame:
    """Segments from lines of features: {"properties": {"seg", "start", "end", "length_m"}}."""
    kind = "struct<properties:struct<seg:int,start:int,end:int,length_m:double>>"
    return spark.read.text(path).select(F.from_json("value", kind).alias("f")).where("f.properties.seg is not null").select("f.properties.*")


def write_model(fhat: DataFrame, path: str, buckets: int = 64) -> None:
    """Estimated counts, laid out by interval and user bucket, so that a query reads one folder and a few row groups."""
    fhat.withColumn("bucket", F.pmod(F.xxhash64("user"), F.lit(buckets)).cast("int")).repartition("t", "bucket").sortWithinPartitions("user").write.mode("overwrite").partitionBy("t", "bucket").parquet(path)


def read_model(spark: SparkSession, path: str, queries: DataFrame | None = None, buckets: int = 64) -> DataFrame:
    """Counts of a model; with queries (user, t), only what they need (dynamic partition pruning on t and bucket)."""
    model = spark.read.parquet(path)
    if queries is not None:
        asked = queries.select("user", "t").distinct().withColumn("bucket", F.pmod(F.xxhash64("user"), F.lit(buckets)).cast("int"))
        model = model.join(asked, ["user", "t", "bucket"], "left_semi")
    return model.select("user", "kind", "a", "b", F.col("t").cast("int").alias("t"), "f")


def save_bucketed(df: DataFrame, name: str, key: str = "user", buckets: int = 16) -> None:
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def save_routes(answers: DataFrame, path: str, fmt: str = "parquet") -> None:
    out = answers if fmt != "csv" else answers.withColumn("path", F.concat_ws(" ", F.transform("path", lambda s: s.cast("string"))))
    out.write.mode("overwrite").option("header", True).format(fmt).save(path)
