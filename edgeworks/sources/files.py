"""Edge files, stored layouts and result sinks."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "src long, dst long, w long"


def edge_text(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#", weighted: bool = True) -> DataFrame:
    """A text edge list with comment lines; a missing weight is 1. The schema is fixed, never inferred."""
    df = spark.read.csv(path, schema=EDGE_SCHEMA if weighted else "src long, dst long", sep=sep, comment=comment)
    return df.withColumn("w", F.coalesce("w", F.lit(1).cast("long")) if weighted else F.lit(1).cast("long"))


def edge_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.json(path, schema=EDGE_SCHEMA)


def edge_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(EDGE_SCHEMA).orc(path)


def save_layout(df: DataFrame, path: str, kind: str, by: list[str] | None = None, **facts) -> None:
    """Store a layout, partitioned where later reads prune, with a manifest of what it is."""
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*by) if by else writer).parquet(f"{path}/data")
    spark = df.sparkSession
    spark.createDataFrame([(json.dumps({"kind": kind, "by": by or [], **facts}),)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load_layout(spark: SparkSession, path: str, kind: str) -> tuple[DataFrame, dict]:
    """A stored layout and its manifest; a manifest of another kind is an error."""
    facts = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    if facts["kind"] != kind:
        raise ValueError(f"{path} holds a {facts['kind']}, not a {kind}")
    return spark.read.parquet(f"{path}/data"), facts


def store(df: DataFrame, path: str | None, form: str = "parquet") -> None:
    """Store a result; ``noop`` runs the plan and keeps nothing."""
    if form == "noop":
        df.write.format("noop").mode("overwrite").save()
    else:
        df.write.format(form).mode("overwrite").save(path)


def register(edges: DataFrame, n: int, name: str) -> None:
    """The graph as views ``<name>_edges`` and ``<name>_vertices`` for SQL."""
    edges.createOrReplaceTempView(f"{name}_edges")
    edges.sparkSession.range(n).createOrReplaceTempView(f"{name}_vertices")
