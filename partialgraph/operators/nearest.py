"""Nearest vectors by inner product: blocks of vectors against blocks of vectors, as matrix products.

A cell of the grid holds a bounded number of blocks on either side and keeps the k best of each of its
vectors, so n * k rows for each column of cells are shuffled, never the pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import cut

DIM = 64
#: Components from here on (either sign) take no part: DIM products of smaller ones are exact in 64-bit floats.
LARGE = 2**23
#: Most blocks on either side of a cell, and cells on either side of a grid that has blocks for so many.
CELL_BLOCKS, SPREAD = 16, 6
QUERIES, SHARD = 256, 4096  # rows of one product


def _pack(block_rows: int):
    def run(batches):
        part, made = TaskContext.get().partitionId(), 0
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            flat = batch.column(1).flatten().to_numpy(zero_copy_only=False).astype(np.int32).reshape(len(ids), DIM)
            for at in range(0, len(ids), block_rows):
                some = slice(at, at + block_rows)
                yield pa.RecordBatch.from_arrays([pa.array([(part << 24) + made], pa.int64()), pa.array([ids[some].tobytes()], pa.binary()), pa.array([flat[some].tobytes()], pa.binary())], ["block", "ids", "rows"])
                made += 1

    return run


def _unpack(table) -> tuple[np.ndarray, np.ndarray]:
    """Ids and vectors of all blocks, by id."""
    ids = np.concatenate([np.empty(0, np.int64), *[np.frombuffer(x, np.int64) for x in table.column("ids").to_pylist()]])
    rows = np.concatenate([np.empty((0, DIM), np.int32), *[np.frombuffer(x, np.int32).reshape(-1, DIM) for x in table.column("rows").to_pylist()]])
    order = np.argsort(ids, kind="stable")
    return ids[order], rows[order]


def best(ids: np.ndarray, rows: np.ndarray, names: np.ndarray, shard: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, place in names, score) of the k best of each row: highest score, then first place; names are in order."""
    at, place, score = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, shard.dtype)
    least = np.full(len(ids), -np.inf, shard.dtype)  # k-th best so far
    for begin in range(0, len(names), SHARD):
        here = names[begin : begin + SHARD]
        product = rows @ shard[begin : begin + SHARD].T
        first, last = np.searchsorted(here, ids, "left"), np.searchsorted(here, ids, "right")
        for i in np.flatnonzero(last > first):
            product[i, first[i] : last[i]] = -np.inf
        if begin == 0 and len(here) > k:
            more = product >= np.partition(product, len(here) - k, axis=1)[:, len(here) - k, None]
        else:  # places only rise, so a later equal score does not count
            more = product > least[:, None]
        i, j = np.nonzero(more)
        found = product[i, j]
        real = found > -np.inf
        if not real.any():
            continue
        at, place, score = np.concatenate([at, i[real]]), np.concatenate([place, j[real] + begin]), np.concatenate([score, found[real]])
        order = np.lexsort((place, -score, at))
        at, place, score = at[order], place[order], score[order]
        begins = np.searchsorted(at, at, "left")
        kept = np.arange(len(at)) - begins < k
        at, place, score = at[kept], place[kept], score[kept]
        ends = np.searchsorted(at, np.arange(len(ids)), "right")
        full = ends - np.searchsorted(at, np.arange(len(ids)), "left") == k
        least[full] = score[ends[full] - 1]
    return at, place, score


def _cell(k: int):
    def run(key, left, right):
        (ids, rows), (names, shard) = _unpack(left), _unpack(right)
        most = lambda x: int(np.abs(x).max(initial=0))
        kind = np.float32 if most(rows) * most(shard) * DIM < 2**24 else np.float64  # exact in either
        shard, out = shard.astype(kind), []
        for begin in range(0, len(ids), QUERIES):
            own = ids[begin : begin + QUERIES]
            at, place, score = best(own, rows[begin : begin + QUERIES].astype(kind), names, shard, k)
            out.append(pa.table({"src": own[at], "dst": names[place], "w": score.astype(np.int64)}))
        return pa.concat_tables(out) if out else pa.table({c: pa.array([], pa.int64()) for c in ("src", "dst", "w")})

    return run


def nearest(vectors: DataFrame, k: int, block_rows: int = 2048) -> DataFrame:
    """(src, dst, w) of (vec_id, e): at least the k best of each vec_id, a few of each cell; the caller picks the k.

    ``e`` has DIM whole numbers under LARGE.  Rows that share a vec_id are not paired with one another.
    """
    packed = cut(vectors.select(F.col("vec_id").cast("long"), "e").mapInArrow(_pack(block_rows), "block long, ids binary, rows binary"))
    names = sorted(r.block for r in packed.select("block").collect())  # one number for each block
    tiles = min(len(names), max(SPREAD, -(-len(names) // CELL_BLOCKS))) or 1
    placed = packed.join(F.broadcast(packed.sparkSession.createDataFrame([(b, n % tiles) for n, b in enumerate(names)], "block long, tile int")), "block")
    every = F.explode(F.sequence(F.lit(0), F.lit(tiles - 1)))
    own = placed.select("ids", "rows", F.col("tile").alias("x"), every.alias("y"))
    # New names: with attributes in common, a cogroup loses columns of its second side.
    mate = placed.select(F.col("ids").alias("ids"), F.col("rows").alias("rows"), F.col("tile").alias("y"), every.alias("x"))
    return own.groupBy("x", "y").cogroup(mate.groupBy("x", "y")).applyInArrow(_cell(k), "src long, dst long, w long")
