"""Exact nearest neighbours by dense products of blocks, on the executors."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship

#: Values of the vectors that every task gets at once; the driver holds no more than that either.
CHUNK_VALUES = 1 << 22
#: Similarities that a task holds at once.
BLOCK_VALUES = 1 << 22
#: What products in another order of additions may differ by, and rounding to nine digits.
NEAR = 4e-9


def units(vectors: np.ndarray) -> np.ndarray:
    """Vectors of length one, with additions from left to right; a vector of zeros stays."""
    length = np.sqrt(np.cumsum(vectors * vectors, axis=1)[:, -1:]) if vectors.size else np.ones((len(vectors), 1))
    return vectors / np.where(length == 0, 1.0, length)


def _matrix(column: pa.Array) -> np.ndarray:
    flat = np.asarray(column.flatten()).astype(np.float64)
    return units(flat.reshape(len(column), -1) if len(column) else np.zeros((0, 1)))


def top(ids: np.ndarray, x: np.ndarray, other: np.ndarray, y: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(src, dst, similarity): each row's k most similar others, ties in nine digits by id.

    A product of whole blocks finds what may be among them; its similarities are then added from left to right, as their definition is.
    """
    found = []
    rows = max(1, BLOCK_VALUES // max(1, len(other)))
    for a in range(0, len(ids), rows):
        own = ids[a : a + rows]
        near = x[a : a + rows] @ y.T
        near[own[:, None] == other[None, :]] = -np.inf
        at = min(k, near.shape[1])
        floor = np.partition(near, near.shape[1] - at, axis=1)[:, near.shape[1] - at]
        r, c = np.nonzero((near >= floor[:, None] - NEAR) & (near > -np.inf))
        dot = np.zeros(len(r))
        for d in range(x.shape[1]):
            dot += x[a + r, d] * y[c, d]
        order = np.lexsort((other[c], -np.round(dot, 9), r))
        r, c, dot = r[order], c[order], dot[order]
        first = np.searchsorted(r, np.arange(len(own)))
        keep = np.arange(len(r)) - first[r] < k
        found.append((own[r[keep]], other[c[keep]], dot[keep]))
    return tuple(np.concatenate(p) for p in zip(*found, strict=True))


def _against(other: np.ndarray, y: np.ndarray, k: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield pa.RecordBatch.from_arrays([pa.array(v) for v in top(np.asarray(batch.column(0)), _matrix(batch.column(1)), other, y, k)], ["src", "dst", "weight"])

    return run


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """(src, dst, weight) for vectors (id, v): each one's k most similar others within each chunk of the table, so the k most similar ones are among them.

    Every vector meets every other one. Chunks are dealt by a hash and sent to all tasks one by one; no vector is shuffled.
    """
    spark = vectors.sparkSession
    ship(spark)
    own = vectors.where("id is not null and v is not null")
    size = own.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("width")).first()
    chunks = max(1, -(-size["n"] * (size["width"] or 1) // CHUNK_VALUES))
    parts = None
    for i in range(chunks):
        held = own.where(F.pmod(F.xxhash64("id"), F.lit(chunks)) == i).toArrow()
        if held.num_rows:
            found = own.repartition(spark.sparkContext.defaultParallelism).mapInArrow(_against(np.asarray(held.column(0)), _matrix(held.column(1).combine_chunks()), k), "src long, dst long, weight double")
            parts = found if parts is None else parts.union(found)
    return parts if parts is not None else spark.createDataFrame([], "src bigint, dst bigint, weight double")
