"""Table and edge-list readers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, separator: str = r"\s+") -> DataFrame:
    """Edges (src, dst, w) of a text file with one edge a line; ``#`` starts a comment, w is 1 if absent.

    Lines without two whole numbers are left out; repeated edges keep their least weight.
    """
    parts = F.split(F.trim("value"), separator)
    rows = spark.read.text(path).where("not startswith(trim(value), '#')")
    number = lambda i: F.get(parts, F.lit(i)).try_cast("long")
    rows = rows.select(number(0).alias("src"), number(1).alias("dst"), F.coalesce(number(2), F.lit(1)).alias("w"))
    return rows.where("src is not null and dst is not null").groupBy("src", "dst").agg(F.min("w").alias("w"))


def events_json(spark: SparkSession, path: str) -> DataFrame:
    """Events of JSON lines with a fixed schema."""
    return spark.read.schema("event_id long, ts timestamp, user_id long, event_type string, value double, props string").json(path)
