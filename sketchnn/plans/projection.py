"""The sketch: m Gaussian projections of every vector."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.functions.vectors import dot, matrix


def gaussian_directions(d: int, m: int, seed: int = 42) -> np.ndarray:
    """An m x d matrix of independent standard normals: drawn once on the driver, so no partitioning can change it."""
    return np.random.default_rng(seed).standard_normal((m, d))


def directions_table(spark: SparkSession, directions: np.ndarray) -> DataFrame:
    """(j, i, w): the matrix as a table, for SQL and for sparse vectors."""
    return spark.createDataFrame([(j, i, float(w)) for j, row in enumerate(directions) for i, w in enumerate(row)], "j int, i int, w double")


def sketch_columns(m: int) -> list[str]:
    return [f"s{j}" for j in range(m)]


def project(df: DataFrame, directions: np.ndarray, vec: str = "vec", kernel: str = "matrix") -> DataFrame:
    """``df`` without ``vec`` and with s0..s{m-1}; map only.

    Kernels give the same numbers to rounding: ``matrix`` multiplies Arrow batches (the
    default), ``unrolled`` is compiled arithmetic for short vectors, ``fold`` is the plain
    expression that documents both.
    """
    m, d = directions.shape
    kept = [c for c in df.columns if c != vec]
    if kernel == "matrix":
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                # Sums in one order whatever the batch: equal vectors have equal sketches, to the last bit.
                s = np.einsum("ij,kj->ik", matrix(b.column(b.schema.get_field_index(vec)), d), directions)
                yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in kept], *[pa.array(np.ascontiguousarray(s[:, j])) for j in range(m)]], names=[*kept, *sketch_columns(m)])

        types = dict(df.dtypes)
        return df.mapInArrow(run, ", ".join([f"`{c}` {types[c]}" for c in kept] + [f"{s} double" for s in sketch_columns(m)]))
    if kernel == "unrolled":
        if d > 128:
            raise ValueError("unrolled arithmetic is for up to 128 components")
        def sums(row: np.ndarray):
            out = F.lit(0.0)
            for i, w in enumerate(row):
                out = out + F.col(vec)[i] * F.lit(float(w))
            return out

        return df.select(*kept, *[sums(directions[j]).alias(s) for j, s in enumerate(sketch_columns(m))])
    if kernel == "fold":
        return df.select(*kept, *[dot(F.col(vec), F.array(*[F.lit(float(w)) for w in directions[j]])).alias(s) for j, s in enumerate(sketch_columns(m))])
    raise ValueError("kernel is matrix, unrolled or fold")


def project_sparse(cells: DataFrame, directions: np.ndarray) -> DataFrame:
    """Sketch of vectors given as (id, i, x) cells: a join with the small directions table and one sum."""
    m = directions.shape[0]
    table = directions_table(cells.sparkSession, directions).groupBy("i").pivot("j", list(range(m))).agg(F.first("w"))
    joined = cells.join(F.broadcast(table), "i")
    return joined.groupBy("id").agg(*[F.sum(F.col("x") * F.col(str(j))).alias(s) for j, s in enumerate(sketch_columns(m))])


def project_queries(queries: DataFrame, directions: np.ndarray) -> DataFrame:
    """(qid, q0..q{m-1}): the queries under the same directions."""
    m = directions.shape[0]
    s = project(queries.select("qid", "qvec"), directions, "qvec")
    return s.select("qid", *[F.col(c).alias(f"q{j}") for j, c in enumerate(sketch_columns(m))])
