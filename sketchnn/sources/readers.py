"""Vectors from files of several formats, each as ``id long, vec array<double>``."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_parquet_vectors(spark: SparkSession, path: str, id_col: str, vec_col: str) -> DataFrame:
    return spark.read.parquet(path).select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))


def read_orc_vectors(spark: SparkSession, path: str, id_col: str, vec_col: str) -> DataFrame:
    return spark.read.orc(path).select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))


def read_json_vectors(spark: SparkSession, path: str, id_col: str = "id", vec_col: str = "vec") -> DataFrame:
    return spark.read.schema(f"`{id_col}` long, `{vec_col}` array<double>").json(path).select(F.col(id_col).alias("id"), F.col(vec_col).alias("vec"))


def read_csv_vectors(spark: SparkSession, path: str, d: int, header: bool = False) -> DataFrame:
    """One row a line: the id, then ``d`` numbers."""
    schema = "id long, " + ", ".join(f"x{i} double" for i in range(d))
    return spark.read.schema(schema).option("header", header).csv(path).select("id", F.array(*[f"x{i}" for i in range(d)]).alias("vec"))


def read_text_vectors(spark: SparkSession, path: str) -> DataFrame:
    """One row a line: the id, then numbers, separated by white space."""
    parts = F.split(F.trim("value"), r"\s+")
    return spark.read.text(path).filter(F.length(F.trim("value")) > 0).select(parts[0].cast("long").alias("id"), F.transform(F.slice(parts, 2, 1_000_000), lambda x: x.cast("double")).alias("vec"))


def read_vecs(spark: SparkSession, path: str, kind: str = "f") -> DataFrame:
    """(file, id, vec) from fvecs, ivecs or bvecs files: each record is a 32-bit length and that many numbers.

    A file is one row of Spark's binary reader, so files should be split to some hundred
    megabytes; ids count from 0 in each file.
    """
    dtype = {"f": np.dtype("<f4"), "i": np.dtype("<i4"), "b": np.dtype("u1")}[kind]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                raw = np.frombuffer(b.column(1)[i].as_py(), np.uint8)
                if not len(raw):
                    continue
                d = int(raw[:4].view("<i4")[0])
                size = 4 + d * dtype.itemsize
                if len(raw) % size:
                    raise ValueError(f"{b.column(0)[i]} does not hold whole records of {d} numbers")
                rows = np.ascontiguousarray(raw.reshape(-1, size)[:, 4:]).view(dtype).astype(float)
                for at in range(0, len(rows), 4096):
                    part = rows[at : at + 4096]
                    vec = pa.ListArray.from_arrays(pa.array(np.arange(0, part.size + 1, d), pa.int32()), pa.array(part.ravel()))
                    yield pa.RecordBatch.from_arrays([pa.array([b.column(0)[i].as_py()] * len(part)), pa.array(np.arange(at, at + len(part))), vec], names=["file", "id", "vec"])

    return spark.read.format("binaryFile").load(path).select("path", "content").mapInArrow(run, "file string, id bigint, vec array<double>")


def memory_vectors(spark: SparkSession, rows: list[tuple[int, list[float]]]) -> DataFrame:
    return spark.createDataFrame(rows, "id long, vec array<double>")
