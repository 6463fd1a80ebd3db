"""Shards of near equal bytes from sampled splitters.

Records are ordered by a hash of their text and then by doc_id.  A size-weighted sample of
these keys gives quantile boundaries of many small ranges; exact sizes of the ranges (a table
of bounded length) place the cuts between shards, and a range that holds a cut, or more than
its share, is subdivided at exact running sizes.  Equal texts stay together unless their group
alone weighs more than a range's share, so a hot group is split and cannot overfill a shard.

Where the cuts fall follows from the records alone, not from the sample: the sample decides only
how the work is dealt out.  Only (key, doc_id, size) travels in these passes, never the text.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

#: Ranges for each shard: this many, or more so that a range has about RANGE_ROWS records.
RANGES_PER_SHARD, RANGE_ROWS = 32, 1_000_000
#: Sampled keys for each range.
SAMPLED = 16
_LOW = -(2**63)


def record_size(text: Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 1


def text_key(text: Column) -> Column:
    """60 bits of the text's MD5 as a whole number; a null text counts as an empty one."""
    return F.conv(F.substring(F.md5(F.coalesce(text, F.lit(""))), 1, 15), 16, 10).cast("long")


def _place(high: np.ndarray, low: np.ndarray, splits: list[tuple[int, int]]) -> np.ndarray:
    """How many splitters (high, low) are at or below each key: binary search on two columns."""
    if not splits:
        return np.zeros(len(high), np.int32)
    s_high = np.array([s[0] for s in splits], np.int64)
    s_low = np.array([s[1] for s in splits], np.int64)
    at = np.searchsorted(s_high, high, "left")
    until = np.searchsorted(s_high, high, "right")
    while (open_ := (at < until)).any():
        middle = np.minimum((at + until) // 2, len(s_low) - 1)
        up = open_ & (s_low[middle] <= low)
        at = np.where(up, middle + 1, at)
        until = np.where(open_ & ~up, middle, until)
    return at.astype(np.int32)


def _placed(keyed: DataFrame, splits: list[tuple[int, int]]) -> DataFrame:
    """keyed with ``piece``, the number of the range between splitters."""

    def run(batch_iter):
        for batch in batch_iter:
            high, low = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("k1", "k2"))
            columns = [batch.column(i) for i in range(batch.num_columns)]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(_place(high, low, splits))], [*batch.schema.names, "piece"])

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in keyed.schema.fields)
    return keyed.mapInArrow(run, f"{fields}, piece int")


def _with_groups_split(keyed: DataFrame, share: float) -> tuple[DataFrame, set[int]]:
    """keyed with keys by which its hot groups can be divided, and the texts that are hot.

    A text is hot if its records weigh more than ``share``; at most total / share texts are.  Rows
    that repeat a (text, doc_id) and together weigh that much are alike, so any key that tells
    them apart will do.
    """
    hot = {r.k1 for r in keyed.groupBy("k1").agg(F.sum("size").alias("s")).where(F.col("s") > share).select("k1").collect()}
    if not hot:
        return keyed, hot
    again = keyed.where(F.col("k1").isin(sorted(hot))).groupBy("k1", "k2").agg(F.sum("size").alias("s"), F.count("*").alias("rows")).where((F.col("s") > share) & (F.col("rows") > 1))
    again = F.broadcast(cut(again.select("k1", "k2", F.lit(True).alias("alike"))))  # fewer than total / share rows
    split = keyed.join(again, ["k1", "k2"], "left")
    own = F.when(F.col("alike"), F.xxhash64("n")).otherwise(F.col("k2"))
    return cut(split.withColumn("k2", own).select(*keyed.columns)), hot


def _splitters(keyed: DataFrame, ranges: int, total: int, hot: set[int]) -> list[tuple[int, int]]:
    """Boundaries of ranges of near equal bytes from a size-weighted sample of SAMPLED keys a range.

    Each record draws -ln(u) / size with u a hash of its key; the least draws are a sample in
    which a record's weight is its size.  Records of a text that is not hot share a range.
    """
    want = SAMPLED * ranges
    u = (F.pmod(F.xxhash64(F.lit(11), "k2", "k1"), F.lit(2**40)) + 1) / float(2**40 + 1)
    drawn = keyed.select("k1", "k2", (-F.log(u) / F.col("size")).alias("draw"))
    # About twice as many draws as wanted are below this bound; the rest need not travel.
    drawn = drawn.where(F.col("draw") <= 2 * want / max(total, 1)).orderBy("draw", "k1", "k2").limit(want)
    sample = sorted((r.k1, r.k2) for r in drawn.select("k1", "k2").collect())
    picks = [sample[len(sample) * i // ranges] for i in range(1, ranges)] if sample else []
    return sorted({(k, low if k in hot else _LOW) for k, low in picks})


def _cuts(placed: DataFrame, splits, sizes: list[tuple[int, int]], shards: int, hot: set[int]) -> list[tuple[int, int]]:
    """Keys at which shards 1, 2, ... begin, exact to one group of equal texts (one record if hot).

    A group goes to the shard in which its middle falls.
    """
    total, at, wanted = sum(s for _, s in sizes), 0, []
    for piece, size in sizes:
        for k in range(1, shards):
            aim = -(-total * k // shards)
            if at < aim <= at + size:
                wanted.append((piece, aim - at))
        at += size
    if not wanted:
        return []
    own = F.when(F.col("k1").isin(sorted(hot)), F.col("k2")).otherwise(F.lit(_LOW)) if hot else F.lit(_LOW)
    inside = placed.where(F.col("piece").isin(sorted({p for p, _ in wanted}))).withColumn("k2", own)
    grouped = inside.groupBy("piece", "k1", "k2").agg(F.sum("size").alias("size"))
    upto = F.sum("size").over(Window.partitionBy("piece").orderBy("k1", "k2"))
    walked = grouped.withColumn("twice", 2 * upto - F.col("size"))
    begins = [F.min(F.when((F.col("piece") == p) & (F.col("twice") >= 2 * aim), F.struct("k1", "k2"))) for p, aim in wanted]
    found = walked.agg(*[c.alias(f"c{i}") for i, c in enumerate(begins)]).first()
    ends = [*splits, (2**63 - 1, 2**63 - 1)]
    return sorted((c.k1, c.k2) if (c := found[f"c{i}"]) else ends[p] for i, (p, _) in enumerate(wanted))


def shard(docs: DataFrame, shards: int = 16) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot) of every row; law ``bytes``: shard sizes near equal.

    ``size`` is the UTF-8 length of the text plus 1, 1 for a null; ``slot`` counts from 0
    without gaps in each shard, in order of the text's key and doc_id, nulls first.  Texts of
    equal key stay together unless their rows weigh more than 1 / (32 * shards) of all bytes;
    then doc_id divides them, and rows that repeat a doc_id are divided one by one.  Rows
    with a null doc_id are placed like any others.  An empty table has no rows; other columns are
    ignored, whatever their names.
    """
    text, id_ = docs["text"], docs["doc_id"].cast("long")
    crc = F.crc32(F.coalesce(text, F.lit("")).cast("binary"))
    keyed = docs.select(id_.alias("id"), text_key(text).alias("k1"), F.coalesce(id_, F.lit(_LOW)).alias("k2"), record_size(text).alias("size"), crc.alias("crc"))
    keyed = cut(keyed.withColumn("n", F.monotonically_increasing_id()))
    all_ = keyed.agg(F.sum("size").alias("size"), F.count("*").alias("rows")).first()
    total = all_["size"] or 0
    keyed, hot = _with_groups_split(keyed, total / (shards * RANGES_PER_SHARD))
    ranges = max(shards * RANGES_PER_SHARD, -(-all_["rows"] // RANGE_ROWS))
    splits = _splitters(keyed, ranges, total, hot)
    ranged = _placed(keyed, splits)
    sizes = sorted((r.piece, r.size) for r in ranged.groupBy("piece").agg(F.sum("size").alias("size")).collect())
    cuts = _cuts(ranged, splits, sizes, shards, hot)
    every = sorted({*splits, *cuts})
    shard_of = [sum(c <= s for c in cuts) for s in [(_LOW, _LOW), *every]]
    final = _placed(keyed, every)
    counts = dict((r.piece, r["count"]) for r in final.groupBy("piece").count().collect())
    places, filled = [], dict.fromkeys(range(shards), 0)
    for piece, own in enumerate(shard_of):
        places.append((piece, own, filled[own]))
        filled[own] += counts.get(piece, 0)
    places = F.broadcast(docs.sparkSession.createDataFrame(places, "piece int, shard int, begin long"))  # one row a range
    row = F.row_number().over(Window.partitionBy("piece").orderBy("k1", "k2", "size", "n"))
    return final.select("id", "size", "crc", "piece", row.alias("row")).join(places, "piece").select(
        F.col("id").alias("doc_id"), "size", F.col("crc").alias("text_crc32"), "shard", (F.col("begin") + F.col("row") - 1).alias("slot")
    )


def digest(docs: DataFrame, shards: int = 16) -> DataFrame:
    """shard()'s rows with the name of the law; ``grown_shard`` is null, as the law ``bytes`` asks."""
    out = shard(docs, shards)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def oracle(shards: int = 16) -> str:
    """DuckDB SQL of the digest over ``documents``: one global order and running sums."""
    aims = ", ".join(map(str, range(1, shards)))
    # CRC-32 by bytes: 3988292384 is its reversed polynomial.
    table = "SELECT list_transform(range(256), lambda i: list_reduce(range(8), lambda c, j: CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END, i)) AS t"
    bytes_ = "list_transform(regexp_extract_all(hex(encode(text)), '..'), lambda x: ('0x' || x)::BIGINT)"
    crc = f"xor(list_reduce({bytes_}, lambda c, b: xor(c >> 8, t[(xor(c, b) & 255) + 1]), 4294967295), 4294967295)"
    return f"""WITH r AS (SELECT doc_id, coalesce(strlen(text), 0) + 1 AS size, coalesce(text, '') AS text, ('0x' || substr(md5(coalesce(text, '')), 1, 15))::BIGINT AS k1, coalesce(doc_id, {_LOW}) AS k2 FROM documents),
weighed AS (SELECT *, sum(size) OVER (PARTITION BY k1) * {shards * RANGES_PER_SHARD} > sum(size) OVER () AS hot, sum(size) OVER (PARTITION BY k1, k2) * {shards * RANGES_PER_SHARD} > sum(size) OVER () AND count(*) OVER (PARTITION BY k1, k2) > 1 AS alike FROM r),
keyed AS (SELECT *, CASE WHEN hot THEN k2 END AS by_id, CASE WHEN alike THEN row_number() OVER (PARTITION BY k1, k2) END AS by_row FROM weighed),
walked AS (SELECT *, 2 * sum(size) OVER (ORDER BY k1, by_id, by_row) - sum(size) OVER (PARTITION BY k1, by_id, by_row) AS twice, sum(size) OVER () AS total FROM keyed),
placed AS (SELECT *, len(list_filter([{aims}], lambda k: twice >= 2 * ((total * k + {shards - 1}) // {shards}))) AS shard FROM walked)
SELECT doc_id, size::BIGINT AS size, {crc} AS text_crc32, 'bytes' AS law, shard::INT AS shard, row_number() OVER (PARTITION BY shard ORDER BY k1, k2) - 1 AS slot, NULL::INT AS grown_shard FROM placed CROSS JOIN ({table})"""
