"""The sketch index: sketches clustered into blocks, and a directory of the blocks' boxes.

The directory stands for the inner nodes of a tree and a block for a leaf: a search first
compares its query with the boxes, and reads only the sketches of blocks that can matter,
and only the vectors of points that pass.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, replace

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.plans.planner import SearchPlan
from sketchnn.plans.projection import gaussian_directions, project, sketch_columns
from sketchnn.plans.storage import fresh_path, materialize

#: A block id's bits above these name the range partition that the block was laid out in.
GROUP_SHIFT = 32
#: Bits a sketch coordinate contributes to the clustering key.
KEY_BITS = 4


@dataclass(frozen=True)
class SketchIndex:
    """Sketches (id, block_id, s0..), their directory, the vectors (id, vec) and the plan."""

    plan: SearchPlan
    directions: np.ndarray
    sketch: DataFrame
    blocks: DataFrame
    base: DataFrame
    dead: DataFrame | None = None  # ids deleted since the last compaction
    grouped: bool = False  # whether base has ``grp``, the group of blocks that a vector's sketch is in

    @property
    def m(self) -> int:
        return self.directions.shape[0]

    @property
    def d(self) -> int:
        return self.directions.shape[1]

    def live(self, rows: DataFrame) -> DataFrame:
        """``rows`` without those whose id was deleted."""
        return rows if self.dead is None else rows.join(self.dead, "id", "left_anti")


def cluster_key(sketch: DataFrame, m: int) -> DataFrame:
    """``sketch`` with ``key``: the interleaved bits of each coordinate's place among its quantiles, a Morton order."""
    columns = sketch_columns(m)[: 62 // KEY_BITS]
    cells = (1 << KEY_BITS) - 1
    cuts = sketch.agg(*[F.percentile_approx(s, [(i + 1) / (cells + 1) for i in range(cells)], 1000).alias(s) for s in columns]).first()
    key = F.lit(0).cast("long")
    for p, s in enumerate(columns):
        place = F.lit(0)
        for cut in cuts[s] or []:
            place = place + F.when(F.col(s) > F.lit(cut), 1).otherwise(0)
        for bit in range(KEY_BITS):
            taken = F.shiftright(place, bit).bitwiseAND(F.lit(1)).cast("long")
            key = key.bitwiseOR(F.shiftleft(taken, bit * len(columns) + p))
    return sketch.withColumn("key", key)


def cluster_blocks(sketch: DataFrame, m: int, rows_per_block: int) -> DataFrame:
    """(id, block_id, s0..): one range shuffle by the Morton key, then runs of ``rows_per_block`` rows. Written at once, as block ids depend on the placement."""
    placed = cluster_key(sketch, m).repartitionByRange("key", "id").sortWithinPartitions("key", "id")
    row = F.monotonically_increasing_id()
    within = row.bitwiseAND(F.lit((1 << 33) - 1))
    block = F.shiftleft(F.shiftright(row, 33), GROUP_SHIFT) + F.floor(within / rows_per_block).cast("long")
    return materialize(placed.withColumn("block_id", block).select("id", "block_id", *sketch_columns(m)), "sketch")


def block_directory(sketch: DataFrame, m: int) -> DataFrame:
    """(block_id, lo0.., hi0.., cnt): each block's box."""
    return sketch.groupBy("block_id").agg(
        *[F.min(s).alias(f"lo{j}") for j, s in enumerate(sketch_columns(m))], *[F.max(s).alias(f"hi{j}") for j, s in enumerate(sketch_columns(m))],
        F.count(F.lit(1)).alias("cnt"),
    )


#: Boxes of the directory that a group of boxes covers, as a power of two.
PARENT_BITS = 8


def parent_of(block_id: Column) -> Column:
    """The group of boxes that a block is in: neighbours in the clustering order, of one range partition."""
    return F.shiftright(block_id, PARENT_BITS)


def coarse_boxes(blocks: DataFrame, m: int) -> DataFrame:
    """(parent, lo0.., hi0.., cnt): the directory's upper level, a box around each group of boxes."""
    ends = [f(f"{e}{j}").alias(f"{e}{j}") for e, f in (("lo", F.min), ("hi", F.max)) for j in range(m)]
    return blocks.groupBy(parent_of(F.col("block_id")).alias("parent")).agg(*ends, F.sum("cnt").alias("cnt"))


def mindist2(m: int) -> Column:
    """Least squared sketch distance of a point in the box lo/hi to the query q0..: coordinates inside cost nothing."""
    gaps = [F.greatest(F.col(f"lo{j}") - F.col(f"q{j}"), F.col(f"q{j}") - F.col(f"hi{j}"), F.lit(0.0)) for j in range(m)]
    return sum((g * g for g in gaps[1:]), gaps[0] * gaps[0])


def maxdist2(m: int) -> Column:
    """Squared sketch distance of the box's farthest corner: no point in it is farther."""
    gaps = [F.greatest(F.abs(F.col(f"hi{j}") - F.col(f"q{j}")), F.abs(F.col(f"lo{j}") - F.col(f"q{j}"))) for j in range(m)]
    return sum((g * g for g in gaps[1:]), gaps[0] * gaps[0])


def delta2(m: int) -> Column:
    """Squared sketch distance of s0.. to q0..."""
    gaps = [F.col(f"s{j}") - F.col(f"q{j}") for j in range(m)]
    return sum((g * g for g in gaps[1:]), gaps[0] * gaps[0])


def block_group(block_id: Column) -> Column:
    return F.shiftright(block_id, GROUP_SHIFT)


def group_vectors(base: DataFrame, sketch: DataFrame) -> DataFrame:
    """``base(id, vec, grp)`` laid out as the sketch is: a folder for each group of blocks.

    Vectors move once, here. A search then joins on the folder's name too, and Spark reads
    only the folders that hold candidates.
    """
    placed = base.select("id", "vec").join(sketch.select("id", block_group(F.col("block_id")).alias("grp")), "id")
    path = fresh_path(base.sparkSession, "vectors")
    placed.repartition("grp").sortWithinPartitions("id").write.partitionBy("grp").parquet(path)
    return base.sparkSession.read.schema("id long, vec array<double>, grp long").parquet(path)


def build_index(base: DataFrame, plan: SearchPlan, d: int, seed: int = 42, rows_per_block: int = 64, cache: bool = False, group: bool = False) -> SketchIndex:
    """Project, cluster and summarise ``base(id, vec)``.

    ``cache`` keeps the small sketch in memory; ``group`` lays the vectors out in the
    sketch's order as well, for tables far too large to scan for a few candidates.
    """
    directions = gaussian_directions(d, plan.m, seed)
    sketch = cluster_blocks(project(base.select("id", "vec"), directions), plan.m, rows_per_block)
    blocks = materialize(block_directory(sketch, plan.m), "blocks")
    vectors = group_vectors(base, sketch) if group else base
    return SketchIndex(plan, directions, sketch.persist() if cache else sketch, blocks, vectors, None, group)


def write_index(index: SketchIndex, path: str) -> None:
    """Parquet tables under ``path``, and the plan beside them as one row of JSON."""
    index.live(index.sketch).write.mode("overwrite").parquet(f"{path}/sketch")
    vectors = index.live(index.base)
    (vectors.write.partitionBy("grp") if index.grouped else vectors.write).mode("overwrite").parquet(f"{path}/base")
    block_directory(index.sketch.sparkSession.read.parquet(f"{path}/sketch"), index.m).write.mode("overwrite").parquet(f"{path}/blocks")
    about = json.dumps({"plan": asdict(index.plan), "directions": index.directions.tolist(), "grouped": index.grouped})
    index.sketch.sparkSession.createDataFrame([(about,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/plan")


def open_index(spark: SparkSession, path: str, cache: bool = False) -> SketchIndex:
    """An index that ``write_index`` wrote."""
    about = json.loads(spark.read.text(f"{path}/plan", wholetext=True).first()["value"])
    read = lambda name: spark.read.parquet(f"{path}/{name}")
    sketch = read("sketch")
    return SketchIndex(SearchPlan(**about["plan"]), np.array(about["directions"]), sketch.persist() if cache else sketch, read("blocks"), read("base"), None, about["grouped"])


def append(index: SketchIndex, points: DataFrame, rows_per_block: int = 64) -> SketchIndex:
    """With new ``points(id, vec)``, whose ids must not be among those deleted since the last compaction: only they are projected and clustered, into blocks of their own."""
    fresh = cluster_blocks(project(points.select("id", "vec"), index.directions), index.m, rows_per_block)
    # Block ids of a delta must not meet those there: they go on above the highest.
    above = (index.blocks.agg(F.max("block_id")).first()[0] or 0) + 1
    above = ((above >> GROUP_SHIFT) + 1) << GROUP_SHIFT
    fresh = materialize(fresh.withColumn("block_id", F.col("block_id") + F.lit(above)), "delta")
    added = group_vectors(points, fresh) if index.grouped else points.select("id", "vec")
    blocks = index.blocks.unionByName(block_directory(fresh, index.m))
    return replace(index, plan=index.plan.for_n(index.plan.n + points.count()), sketch=index.sketch.unionByName(fresh), blocks=materialize(blocks, "blocks"), base=index.base.unionByName(added))


def delete(index: SketchIndex, ids: DataFrame) -> SketchIndex:
    """Without the points of ``ids(id)``: they are noted, and skipped by every search until ``compact``."""
    gone = index.live(index.sketch.select("id").join(ids.select("id").distinct(), "id", "left_semi"))
    dead = ids.select("id").distinct() if index.dead is None else index.dead.union(ids.select("id")).distinct()
    return replace(index, plan=index.plan.for_n(max(1, index.plan.n - gone.count())), dead=materialize(dead, "dead"))


def compact(index: SketchIndex, rows_per_block: int = 64) -> SketchIndex:
    """Deltas merged, deleted points dropped, blocks clustered anew; no vector is projected again."""
    sketch = cluster_blocks(index.live(index.sketch).drop("block_id"), index.m, rows_per_block)
    vectors = index.live(index.base)
    return replace(index, sketch=sketch, blocks=materialize(block_directory(sketch, index.m), "blocks"), base=group_vectors(vectors, sketch) if index.grouped else materialize(vectors, "base"), dead=None)
