"""Vector tables: ``id long, vec array<double>`` of one fixed length."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# ---- expressions, readable and compiled by Spark as far as arrays are ---------------------


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def l2_squared(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(l2_squared(a, b))


def l1(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(F.aggregate(F.transform(a, lambda x: x * x), F.lit(0.0), lambda s, x: s + x))


def cosine(a: Column, b: Column) -> Column:
    """Null where either vector is zero."""
    both = norm(a) * norm(b)
    return F.when(both > 0, dot(a, b) / both)


def scale(a: Column, by: Column) -> Column:
    return F.transform(a, lambda x: x * by)


def normalise(a: Column) -> Column:
    """Unit length; a zero vector stays as it is."""
    length = norm(a)
    return F.when(length > 0, scale(a, F.lit(1.0) / length)).otherwise(a)


def add(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def subtract(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x - y)


# ---- tables -------------------------------------------------------------------------------


def vector_table(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id, vec): ids as long, components as double whatever numbers they were."""
    return df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))


def validate_vectors(df: DataFrame, d: int, mode: str = "fail") -> DataFrame:
    """Vectors of length ``d`` without null or NaN components. ``drop`` leaves others out; ``fail`` raises when one is read."""
    good = F.col("vec").isNotNull() & (F.size("vec") == d) & ~F.exists("vec", lambda x: x.isNull() | F.isnan(x))
    if mode == "drop":
        return df.filter(good)
    if mode != "fail":
        raise ValueError("mode is fail or drop")
    return df.withColumn("vec", F.when(good, F.col("vec")).otherwise(F.raise_error(F.concat(F.lit("bad vector of id "), F.coalesce(F.col("id").cast("string"), F.lit("null")))).cast("array<double>")))


def dedup_vectors(df: DataFrame) -> DataFrame:
    """One row for each distinct vector: that of the smallest id."""
    return df.groupBy("vec").agg(F.min("id").alias("id")).select("id", "vec")


def holdout(df: DataFrame, most: int = 100) -> tuple[DataFrame, DataFrame]:
    """(base, queries): up to ``most`` rows, and no more than a fifth, in hash order of their ids.

    A bounded top of the table; the base is the rest. Queries are (qid, qvec).
    """
    take = min(most, df.count() // 5)
    picked = df.orderBy(F.md5(F.col("id").cast("string").cast("binary")), "id").limit(take)
    queries = picked.select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    base = df.join(F.broadcast(queries.select(F.col("qid").alias("id"))), "id", "left_anti")
    return base, queries


def scale_to_int(df: DataFrame, factor: float) -> DataFrame:
    """Components times ``factor``, rounded: what the baselines that need integers are given."""
    return df.withColumn("vec", F.transform("vec", lambda x: F.round(x * factor)))


def sparse_to_dense(sparse: Column, d: int) -> Column:
    """array<double> of length d from map<int,double>; absent places are 0."""
    return F.transform(F.sequence(F.lit(0), F.lit(d - 1)), lambda i: F.coalesce(F.try_element_at(sparse, i), F.lit(0.0)))


def dense_to_sparse(vec: Column) -> Column:
    """map<int,double> of the non-zero places."""
    return F.map_from_entries(F.filter(F.transform(vec, lambda x, i: F.struct(i.alias("i"), x.alias("x"))), lambda e: e["x"] != 0))


def matrix(column: pa.Array, d: int) -> np.ndarray:
    """A column of equally long vectors as a matrix, without copying where Arrow allows."""
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), d)


#: Queries that a task may hold as one matrix.
MOST_QUERIES = 20_000


def pair_distances(pairs: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """``pairs(qid, vec, ...)`` with ``dist2`` in place of ``vec``.

    The queries (at most MOST_QUERIES) are one matrix that each task holds,
    so the pairs need not carry their query's vector; distances come a batch at a time.
    """
    rows = queries.select("qid", "qvec").limit(MOST_QUERIES + 1).collect()
    if len(rows) > MOST_QUERIES:
        raise ValueError(f"more than {MOST_QUERIES} queries at once")
    ids = np.array([r["qid"] for r in rows], np.int64)
    order = np.argsort(ids)
    table = np.array([rows[i]["qvec"] for i in order], float).reshape(len(rows), d)
    shared = pairs.sparkSession.sparkContext.broadcast((ids[order], table))
    kept = [c for c in pairs.columns if c != "vec"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, vectors = shared.value
        for b in batches:
            at = np.searchsorted(known, b.column(b.schema.get_field_index("qid")).to_numpy())
            x = matrix(b.column(b.schema.get_field_index("vec")), d)
            out = np.empty(len(at))
            for i in range(0, len(at), 256):
                gap = x[i : i + 256] - vectors[at[i : i + 256]]
                out[i : i + 256] = np.einsum("ij,ij->i", gap, gap)
            yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in kept], pa.array(out)], names=[*kept, "dist2"])
            del b, at, x  # so that a batch is let go before the next is read

    types = dict(pairs.dtypes)
    return pairs.mapInArrow(run, "".join(f"`{c}` {types[c]}, " for c in kept) + "dist2 double")
