"""Tables with explicit schemas, readers and writers of the common formats, temporary views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

DOCUMENTS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])
PAGES = T.StructType([T.StructField("page_id", T.LongType()), T.StructField("url", T.StringType()), T.StructField("html", T.StringType())])
EVENTS = T.StructType([
    T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()),
    T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType()),
])
CONVERSATIONS = T.StructType([T.StructField("conv_id", T.LongType()), T.StructField("turn", T.LongType()), T.StructField("role", T.StringType()), T.StructField("text", T.StringType())])
SCHEMAS = {"documents": DOCUMENTS, "pages": PAGES, "events": EVENTS, "conversations": CONVERSATIONS}
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table of the data folder; text tables carry an explicit schema, so nothing is inferred."""
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, path: str, format: str, schema: T.StructType | None = None, **options: str) -> DataFrame:
    """Parquet, JSON lines, CSV, text, ORC or whole binary files; CSV and JSON need a schema."""
    if format in ("csv", "json") and schema is None:
        raise ValueError(f"{format} needs a schema")
    reader = spark.read.format(format).options(**options)
    return (reader.schema(schema) if schema is not None and format not in ("text", "binaryFile") else reader).load(path)


def write_any(df: DataFrame, path: str, format: str = "parquet", partition_by: tuple[str, ...] = (), **options: str) -> None:
    writer = df.write.mode("overwrite").format(format).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_shingle_index(shingles: DataFrame, table: str, buckets: int = 64) -> None:
    """Shingle rows as a table bucketed and sorted by shingle: later joins on it need no exchange of this side."""
    shingles.write.mode("overwrite").bucketBy(buckets, "shingle").sortBy("shingle").saveAsTable(table)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events with ts as TIMESTAMP (watermarks reject the zone-less type)."""
    return read_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        read_table(spark, sf_dir, name).createOrReplaceTempView(name)


def run_sql(spark: SparkSession, sf_dir: str, query: str) -> DataFrame:
    register_views(spark, sf_dir)
    return spark.sql(query)
