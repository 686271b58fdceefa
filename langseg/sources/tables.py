"""Readers and writers: the given tables, users' own texts, streams, models and corpora."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TEXT_SCHEMA = "doc_id bigint, text string"


def load(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    """The named columns of a given table; nothing else is read from its files."""
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return df.select(*columns) if columns else df


def read_texts(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = TEXT_SCHEMA) -> DataFrame:
    """Users' own texts from parquet, json lines, csv or plain text files (one text per line)."""
    if fmt == "text":
        from pyspark.sql import functions as F

        return spark.read.text(path).select(F.xxhash64("value").alias("doc_id"), F.col("value").alias("text"))
    reader = spark.read.schema(schema)
    return (reader.option("header", True).option("multiLine", True).option("escape", '"') if fmt == "csv" else reader).format(fmt).load(path)


def stream_texts(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream over a folder of Parquet files."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def stream_rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    """A generated stream for soak tests: doc_id, event_time and a short text."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load().selectExpr("value AS doc_id", "timestamp AS event_time", "concat('the text number ', value) AS text")


def write_segments(segments: DataFrame, path: str, fmt: str = "parquet", by: tuple[str, ...] = ()) -> None:
    """Segments as parquet or json, in folders of the columns in `by`."""
    segments.write.mode("overwrite").partitionBy(*by).format(fmt).save(path)
