"""Tables written to the folder that all executors share.

The folder is the cluster's ``spark.checkpoint.dir``. Only where that is unset (tests,
a laptop) a temporary folder is used, and set as the session's checkpoint folder.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_FALLBACK: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The shared scratch folder of this session."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if folder := spark.sparkContext.getCheckpointDir():
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _FALLBACK:
        _FALLBACK[app] = "file://" + tempfile.mkdtemp(prefix="sketchnn-")
        spark.sparkContext.setCheckpointDir(_FALLBACK[app])
    return _FALLBACK[app]


def fresh_path(spark: SparkSession, name: str) -> str:
    """A path under the shared folder that nothing uses yet."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, name: str, compression: str = "zstd") -> DataFrame:
    """Write ``df`` as Parquet under the shared folder and read it back.

    Cuts the lineage like a checkpoint: a lost executor costs a reread, not a recompute.
    """
    path = fresh_path(df.sparkSession, name)
    df.write.option("compression", compression).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def union_all(parts: list[DataFrame], name: str = "part") -> DataFrame:
    """Rows of all parts, by column name; each is written first.

    Parts that end in shuffles on the same keys would else be planned as one union of equal
    partitionings, which adaptive coalescing of one of them can break. Missing columns are null.
    """
    written = [materialize(p, name) for p in parts] if len(parts) > 1 else parts
    out = written[0]
    for p in written[1:]:
        out = out.unionByName(p, allowMissingColumns=True)
    return out
