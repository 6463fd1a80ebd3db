"""Helpers shared by the operators: checked broadcasts, Arrow text columns, held-out documents."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.frames import cut


def few_or_shuffled(ids: DataFrame, most: int = 1_000_000) -> DataFrame:
    """ids, materialised, marked for broadcast if its counted rows are at most ``most``, for a shuffled hash join otherwise."""
    return F.broadcast(ids) if ids.count() <= most else ids.hint("shuffle_hash")


def texts_of(column: pa.Array | pa.ChunkedArray) -> list[bytes | None]:
    """UTF-8 bytes of a text column; nulls stay None."""
    return column.cast(pa.large_binary()).to_pylist()


def held_out(doc_id) -> "F.Column":
    """True for the quarter of documents that no model may learn from; a null id counts as seen by nobody's sample."""
    return F.coalesce(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 4 == 2, F.lit(False))


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


__all__ = ["cut", "few_or_shuffled", "held_out", "read", "texts_of"]
