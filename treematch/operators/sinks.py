"""Matches out of the engine: nested formats as they are, flat ones with a column for each field of a node."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from treematch.operators.joins import fragments

FORMATS = ("parquet", "orc", "json", "csv", "xml")


def flattened(match: DataFrame) -> DataFrame:
    """A column `<node>_<field>` for each field of each returned node."""
    out = []
    for f in match.schema.fields:
        if isinstance(f.dataType, StructType):
            out += [F.col(f"`{f.name}`.{g.name}").alias(f"{f.name}_{g.name}") for g in f.dataType.fields]
        else:
            out.append(F.col(f"`{f.name}`"))
    return match.select(*out)


def write_match(match: DataFrame, path: str, form: str, node: str | None = None, postings: DataFrame | None = None) -> None:
    """Write the rows of `twig_match`. 'xml' writes a text line for each matched subtree of `node`, rebuilt from `postings`."""
    if form not in FORMATS:
        raise ValueError(f"no format {form!r}")
    if form == "xml":
        if node is None or postings is None:
            raise ValueError("a subtree needs its node and the postings")
        fragments(match, node, postings).select("fragment").write.text(path)
    elif form == "csv":
        flattened(match).write.option("header", True).csv(path)
    else:
        match.write.format(form).save(path)


def read_match(spark: SparkSession, path: str, form: str, like: DataFrame) -> DataFrame:
    """Rows as `write_match` was given them, except for 'csv', which stays flat, and 'xml', which is one line a subtree."""
    if form == "xml":
        return spark.read.text(path).withColumnRenamed("value", "fragment")
    if form == "csv":
        return spark.read.schema(flattened(like).schema).option("header", True).csv(path)
    return spark.read.schema(like.schema).format(form).load(path)
