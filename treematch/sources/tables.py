from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Columns of a posting. `segment` cuts a giant document where no root is open; SPINE marks nodes above all segments.
POSTING = ["token", "kind", "doc_id", "segment", "begin", "end", "level", "parent_begin", "node_key"]
SPINE = -1


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def mark_spine(postings: DataFrame) -> DataFrame:
    """Say in the schema that some postings stand above all segments, so that only then segments are joined to them."""
    return postings.withColumn("segment", F.col("segment").alias("segment", metadata={"spine": True}))


def has_spine(postings: DataFrame) -> bool:
    return bool(postings.schema["segment"].metadata.get("spine"))
