"""Collections: the tables that carry documents, and readers and writers for them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.text import without_markup

DOCUMENT = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def collection(spark: SparkSession, sf_dir: str, name: str = "documents") -> DataFrame:
    """(doc_id, text) of a given table as a collection of documents."""
    df = table(spark, sf_dir, name)
    if name == "pages":
        return df.select(F.col("page_id").alias("doc_id"), without_markup(F.col("html")).alias("text"))
    if name == "conversations":
        return df.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")
    if name == "benchmark":
        return df.select(F.col("item_id").alias("doc_id"), "text")
    return df.select("doc_id", "text")


def read_collection(spark: SparkSession, path: str, file_format: str = "parquet", schema: T.StructType | None = None, **options) -> DataFrame:
    """Documents in any format Spark reads; the schema is declared, never inferred from data."""
    reader = spark.read.format(file_format).options(**options)
    return (reader.schema(schema or DOCUMENT)).load(path)


def stream_collection(spark: SparkSession, path: str, schema: T.StructType | None = None, files_per_trigger: int = 1, file_format: str = "parquet") -> DataFrame:
    """A feed of documents: files that arrive in a folder."""
    return spark.readStream.schema(schema or DOCUMENT).option("maxFilesPerTrigger", files_per_trigger).format(file_format).load(path)


def write_collection(docs: DataFrame, path: str, file_format: str = "parquet", mode: str = "errorifexists", **options) -> None:
    docs.write.format(file_format).mode(mode).options(**options).save(path)
