"""Exact top-k by inner product: tiled matrix products, partial selection, tree merging.

Vectors are scaled to whole numbers and packed into blocks.  Query blocks and candidate blocks
meet in a grid of cells; each side of a cell is bounded, and the cells, not the driver, hold the
data.  A cell selects the best of each query by partial selection of one composite number
(score, then smaller id), and lists of a query are merged in a tree of bounded fan-in.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut

SCALE = 64
BLOCK_ROWS = 2048
QUERY_BLOCKS, SHARD_BLOCKS = 2, 4  # blocks on either side of a cell
FAN_IN = 8
#: Scaled components from here on go into blocks of 64-bit numbers of their own.
_NARROW = 2.0**31
_LARGEST = 2.0**63


def _pack(query_step: int):
    def run(batch_iter):
        part, made = TaskContext.get().partitionId(), 0
        for batch in batch_iter:
            ids, lists = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1)
            lengths = lists.value_lengths().to_numpy()
            flat = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
            starts = np.cumsum(lengths) - lengths
            for dim in np.unique(lengths):
                rows = np.flatnonzero(lengths == dim)
                with np.errstate(invalid="ignore", over="ignore"):
                    values = np.floor(flat[starts[rows][:, None] + np.arange(dim)] * SCALE)
                size = np.abs(values).max(1, initial=0)
                fit = np.isfinite(values).all(1) & (size < _LARGEST)
                for wide in (False, True):
                    of = np.flatnonzero(fit & ((size >= _NARROW) == wide))
                    packed = values[of].astype(np.int64 if wide else np.int32)
                    for asked in (False, True):
                        own = np.flatnonzero(ids[rows[of]] % query_step == 0) if asked else np.arange(len(of))
                        for at in range(0, len(own), BLOCK_ROWS):
                            some = own[at : at + BLOCK_ROWS]
                            yield pa.RecordBatch.from_arrays(
                                [pa.array([int(dim)], pa.int32()), pa.array([asked]), pa.array([(part << 24) + made], pa.int64()), pa.array([ids[rows[of[some]]].astype(np.int64).tobytes()], pa.binary()), pa.array([packed[some].tobytes()], pa.binary())],
                                ["dim", "asked", "block", "ids", "rows"],
                            )
                            made += 1

    return run


def _exact(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whole-number product of rows of a and rows of b; what 64 bits cannot hold becomes +-(2**63 - 1)."""
    most = lambda x: max(-int(x.min(initial=0)), int(x.max(initial=0)))
    bound = most(a) * most(b) * a.shape[1]
    if bound < 2**53:
        return (a.astype(np.float64) @ b.astype(np.float64).T).astype(np.int64)
    if bound < 2**63:
        return a.astype(np.int64) @ b.astype(np.int64).T
    whole = a.astype(object) @ b.astype(object).T
    return np.clip(whole, -(2**63) + 1, 2**63 - 1).astype(np.int64)


def _product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact product; the few rows with large numbers are multiplied apart, so the rest stays fast."""
    out = np.empty((len(a), len(b)), np.int64)
    large = lambda x: (np.abs(x.astype(np.float64)) >= 2.0**23).any(1)
    la, lb = large(a), large(b)
    for i in (la, ~la):
        for j in (lb, ~lb):
            if i.any() and j.any():
                out[np.ix_(i, j)] = _exact(a[i], b[j])
    return out


def best_of(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best (score, id) of one row of scores: highest score, then smaller id."""
    width = len(ids)
    order = np.lexsort((ids, -scores))[:k] if width <= k else None
    if order is None:
        limit = np.partition(scores, width - k)[width - k]
        above, level = np.flatnonzero(scores > limit), np.flatnonzero(scores == limit)
        level = level[np.argsort(ids[level], kind="stable")[: k - len(above)]]
        some = np.concatenate([above, level])
        order = some[np.lexsort((ids[some], -scores[some]))]
    return scores[order], ids[order]


def _unpack(ids: bytes, rows: bytes, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids and vectors of a block, whose numbers have 32 or 64 bits."""
    names = np.frombuffer(ids, np.int64)
    kind = np.int64 if len(rows) == 8 * dim * len(names) else np.int32
    return names, np.frombuffer(rows, kind).reshape(len(names), dim)


def _cell(k: int):
    def run(key, left, right):
        dim = key[0].as_py()
        out = {"asker": [], "query_id": [], "scores": [], "ids": []}
        unpack = lambda t: [_unpack(i, r, dim) for i, r in zip(t.column("ids").to_pylist(), t.column("rows").to_pylist(), strict=True)] if t.num_rows else []
        held = unpack(right)
        shard_ids = np.concatenate([np.empty(0, np.int64), *[i for i, _ in held]])
        shard = np.concatenate([np.empty((0, dim), np.int32), *[r for _, r in held]])
        blocks = left.column("block").to_pylist() if left.num_rows else []
        for block, (ids, rows) in zip(blocks, unpack(left), strict=True):
            for at in range(0, len(ids), 256):
                product = _product(rows[at : at + 256], shard)
                for i, scores in enumerate(product, at):
                    other = np.flatnonzero(shard_ids != ids[i])
                    if len(other):
                        best, names = best_of(scores[other], shard_ids[other], k)
                        out["asker"].append(block * BLOCK_ROWS + i)
                        out["query_id"].append(int(ids[i]))
                        out["scores"].append(best)
                        out["ids"].append(names)
        lists = lambda x: pa.array(x, pa.list_(pa.int64()))
        return pa.table({"asker": pa.array(out["asker"], pa.int64()), "query_id": pa.array(out["query_id"], pa.int64()), "scores": lists(out["scores"]), "ids": lists(out["ids"])})

    return run


def top_k(vectors: DataFrame, k: int = 20, query_step: int = 20) -> DataFrame:
    """(query_id, rank, vec_id, score) for every vector (vec_id, embedding) whose id is a multiple.

    Components become floor(64 * x).  Every other vector of the same length is a candidate.
    Rows with a null id or vector, with null or non-finite components, or with components that
    do not fit 64 bits once scaled, take no part.  Products are exact; a score that 64 bits
    cannot hold is 2**63 - 1 or its negative, and ranks as that.  Ties go to the smaller vec_id;
    rows that repeat a vec_id are each a candidate and each a query, but not for one another.
    Fewer than k candidates give fewer rows; other columns are ignored, whatever their names.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("v"))
    rows = rows.where("id is not null and v is not null").where(F.forall("v", lambda x: x.isNotNull()))
    blocks = cut(rows.mapInArrow(_pack(query_step), "dim int, asked boolean, block long, ids binary, rows binary"))
    n = dict((r.asked, r["count"]) for r in blocks.groupBy("asked").count().collect())
    across = {True: -(-n.get(True, 0) // QUERY_BLOCKS) or 1, False: -(-n.get(False, 0) // SHARD_BLOCKS) or 1}
    # Block numbers have gaps, so cells are filled by hash; twice as many keep them small.
    own = lambda side: F.pmod(F.xxhash64("block"), F.lit(across[side])).cast("int")
    every = lambda side: F.explode(F.sequence(F.lit(0), F.lit(across[side] - 1)))
    asked = blocks.where("asked").withColumn("x", own(True)).withColumn("y", every(False))
    # New names: with attributes in common, a cogroup loses columns of its second side.
    shards = blocks.where("not asked").select(*[F.col(c).alias(c) for c in blocks.columns]).withColumn("y", own(False)).withColumn("x", every(True))
    key = ["dim", "x", "y"]
    lists = asked.groupBy(key).cogroup(shards.groupBy(key)).applyInArrow(_cell(k), "asker long, query_id long, scores array<long>, ids array<long>")
    pair = F.arrays_zip(F.transform("scores", lambda s: -s).alias("low"), F.col("ids").alias("id"))
    lists = lists.select("asker", "query_id", pair.alias("top"), F.pmod(F.hash("top"), F.lit(across[False])).alias("leaf"))
    width = across[False]
    while width > 1:
        width = -(-width // FAN_IN)
        merged = F.slice(F.array_sort(F.flatten(F.collect_list("top"))), 1, k)
        lists = lists.groupBy("asker", "query_id", F.pmod("leaf", F.lit(width)).alias("leaf")).agg(merged.alias("top"))
    out = lists.select("query_id", F.posexplode("top").alias("at", "hit"))
    return out.select("query_id", (F.col("at") + 1).alias("rank"), F.col("hit.id").alias("vec_id"), (-F.col("hit.low")).alias("score"))


ORACLE = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)::BIGINT) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND list_bool_and(list_transform(embedding, lambda x: coalesce(isfinite(x), false)))),
scored AS (SELECT q.vec_id AS query_id, c.vec_id AS vec_id, list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i]))::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.e) = len(c.e) WHERE q.vec_id % 20 = 0),
ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM scored)
SELECT query_id, rank::INT AS rank, vec_id, score FROM ranked WHERE rank <= 20"""
