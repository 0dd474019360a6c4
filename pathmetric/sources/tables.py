"""Readers and writers: tables with pinned columns, point files, embeddings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import (
    ArrayType,
    DoubleType,
    FloatType,
    IntegerType,
    StringType,
    StructField,
    StructType,
)

POINT = StructType([StructField("x", DoubleType()), StructField("y", DoubleType())])
PATHS = StructType(
    [StructField("path_id", StringType()), StructField("n", IntegerType()), StructField("pts", ArrayType(POINT))]
)
POINT_RECORDS = StructType(
    [
        StructField("path_id", StringType()),
        StructField("ord_ts", StringType()),
        StructField("ord_tie", StringType()),
        StructField("x", DoubleType()),
        StructField("y", DoubleType()),
    ]
)
EMBEDDINGS = StructType([StructField("path_id", StringType()), StructField("emb", ArrayType(FloatType()))])
BAD_RECORD = "_bad_record"


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table, with only the columns asked for (they reach the Parquet scan)."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_points(spark: SparkSession, path: str, kind: str = "parquet", schema: StructType = POINT_RECORDS) -> DataFrame:
    """Point records from Parquet, ORC, CSV or JSON lines, never with an inferred schema.

    Text formats get a column ``_bad_record`` that keeps what does not parse.
    """
    if kind in ("parquet", "orc"):
        return spark.read.schema(schema).format(kind).load(path)
    with_bad = StructType([*schema.fields, StructField(BAD_RECORD, StringType())])
    reader = spark.read.schema(with_bad).option("columnNameOfCorruptRecord", BAD_RECORD).option("mode", "PERMISSIVE")
    return reader.option("header", "true").csv(path) if kind == "csv" else reader.json(path)


def write_paths(paths: DataFrame, path: str, partitions: int | None = None) -> None:
    """Paths as Parquet, dealt by ``path_id`` so that later readers find it clustered."""
    out = paths.repartition(partitions, "path_id") if partitions else paths
    out.sortWithinPartitions("path_id").write.mode("overwrite").parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, key: str = "path_id") -> None:
    """A bucketed table: two such tables join on ``key`` without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def write_embeddings(emb: DataFrame, path: str, fingerprint: str, parts: int = 64) -> None:
    """Embeddings by hash part, marked with the fingerprint of their model."""
    part = F.pmod(F.xxhash64("path_id"), F.lit(parts)).cast("int")
    emb.withColumn("model", F.lit(fingerprint)).withColumn("part", part).write.mode("overwrite").partitionBy("part").parquet(path)


def read_embeddings(spark: SparkSession, path: str, fingerprint: str) -> DataFrame:
    """Embeddings of one model; refuses files another model made."""
    df = spark.read.parquet(path)
    other = df.filter(F.col("model") != fingerprint).limit(1).count()
    if other:
        raise ValueError("these embeddings come from another model")
    return df.select("path_id", "emb")


def write_lists(answers: DataFrame, path: str) -> None:
    """Plain answer lists as JSON lines."""
    answers.write.mode("overwrite").json(path)


def stream_points(spark: SparkSession, path: str, schema: StructType, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def stream_rate(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """Generated points ``path_id, ts, x, y`` for smoke runs of a stream."""
    rate = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    v = F.col("value")
    return rate.select(
        (v % 5).cast("string").alias("path_id"),
        F.col("timestamp").alias("ts"),
        (v % 17).cast("double").alias("x"),
        (v % 13).cast("double").alias("y"),
    )
