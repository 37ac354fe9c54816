"""Vector sets from the tables: each function gives ``id long, vec array<double>``."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.functions.vectors import vector_table

#: a-z, 0-9 and everything else.
SYMBOLS = 37
BIGRAMS = SYMBOLS * SYMBOLS
# The months and flags that order profiles cover, and the event types of user profiles.
FIRST_MONTH, MONTHS = 1995 * 12, 83  # 1995-01 to 2001-11
FLAGS = ("A", "N", "R")
HOURS = 24
MOST_TYPES = 1000


def embedding_vectors(embeddings: DataFrame) -> DataFrame:
    return vector_table(embeddings, "vec_id", "embedding")


_CODE = np.array([b - 97 if 97 <= b <= 122 else b - 65 if 65 <= b <= 90 else b - 48 + 26 if 48 <= b <= 57 else 36 for b in range(128)], np.int64)


def bigram_vectors(df: DataFrame, id_col: str = "doc_id", text: str = "text", unit: bool = False) -> DataFrame:
    """Counts of the 37 x 37 character pairs of each text, lower-cased; optionally of unit length.

    Characters are coded in bulk, so the cost is linear in the text. Null and one-character
    texts give the zero vector.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                out = np.zeros((part.num_rows, BIGRAMS))
                for i, t in enumerate(part.column(1)):
                    points = np.frombuffer((t.as_py() or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
                    code = np.where(points < 128, _CODE[np.minimum(points, 127)], 36)
                    if len(code) > 1:
                        out[i] = np.bincount(code[:-1] * SYMBOLS + code[1:], minlength=BIGRAMS)
                if unit:
                    out /= np.maximum(np.sqrt((out * out).sum(axis=1)), 1e-300)[:, None]
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, out.size + 1, BIGRAMS), pa.int32()), pa.array(out.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0), lists], names=["id", "vec"])

    return df.select(F.col(id_col).cast("long").alias("id"), F.col(text)).mapInArrow(run, "id bigint, vec array<double>")


def bigram_cells(df: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, i, x): the same counts as sparse cells, in SQL functions only. The text is cut into characters once."""
    def code(c: Column) -> Column:
        a = F.ascii(c)
        plain = F.length(c) == F.octet_length(c)
        return F.when(plain & a.between(97, 122), a - 97).when(plain & a.between(48, 57), a - 48 + 26).otherwise(36)

    chars = F.filter(F.split(F.lower(F.col(text)), ""), lambda c: c != "")
    coded = df.select(F.col(id_col).cast("long").alias("id"), F.transform(chars, code).alias("c"))
    pairs = F.zip_with(F.slice("c", 1, F.greatest(F.size("c") - 1, F.lit(0))), F.slice("c", 2, F.greatest(F.size("c") - 1, F.lit(0))), lambda a, b: a * SYMBOLS + b)
    return coded.filter(F.size("c") > 1).select("id", F.explode(pairs).alias("i")).groupBy("id", "i").agg(F.count(F.lit(1)).cast("double").alias("x"))


def _dense(cells: DataFrame, d: int) -> DataFrame:
    """(id, vec) from (id, i, x) cells with at most one row a cell."""
    packed = cells.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("i", "x"))).alias("m"))
    return packed.select("id", F.transform(F.sequence(F.lit(0), F.lit(d - 1)), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0.0))).alias("vec"))


def event_types(events: DataFrame) -> list[str]:
    """The event types that occur, in order. Each is HOURS dimensions, so more than MOST_TYPES are refused, not dropped."""
    found = [r[0] for r in events.select("event_type").filter("event_type IS NOT NULL").distinct().orderBy("event_type").limit(MOST_TYPES + 1).collect()]
    if len(found) > MOST_TYPES:
        raise ValueError(f"more than {MOST_TYPES} event types: a profile would have over {MOST_TYPES * HOURS} dimensions")
    return found


def user_cells(events: DataFrame, types: list[str], keys: tuple[str, ...] = ("user_id",)) -> DataFrame:
    """(keys, i, x): how many events of each type and hour of day."""
    place = F.array_position(F.array(*[F.lit(t) for t in types]), F.col("event_type")).cast("int") - 1
    return events.groupBy(*keys, (place * HOURS + F.hour("ts")).alias("i")).agg(F.count(F.lit(1)).cast("double").alias("x"))


def user_profiles(events: DataFrame, types: list[str] | None = None) -> DataFrame:
    """Each user's events by type and hour of day: 120 numbers for five types."""
    types = types or event_types(events)
    return _dense(user_cells(events, types).withColumnRenamed("user_id", "id"), len(types) * HOURS)


def order_cells(lineitem: DataFrame) -> DataFrame:
    """(id, i, x): quantity of each part by ship month and return flag."""
    month = F.year("l_shipdate") * 12 + F.month("l_shipdate") - 1 - FIRST_MONTH
    flag = F.array_position(F.array(*[F.lit(f) for f in FLAGS]), F.col("l_returnflag")).cast("int") - 1
    rows = lineitem.select(F.col("l_partkey").alias("id"), (month * len(FLAGS) + flag).alias("i"), F.col("l_quantity").alias("q")).filter(month.between(0, MONTHS - 1) & (flag >= 0))
    return rows.groupBy("id", "i").agg(F.sum("q").alias("x"))


def order_profiles(lineitem: DataFrame) -> DataFrame:
    """Each part's quantities by month and flag (249 numbers), each column to mean 0 and variance 1.

    The columns' moments are one small aggregate over the cells; absent cells count as zeros.
    """
    cells, d = order_cells(lineitem), MONTHS * len(FLAGS)
    n = cells.select("id").distinct().count()
    sums = {r["i"]: (r["s"], r["q"]) for r in cells.groupBy("i").agg(F.sum("x").alias("s"), F.sum(F.col("x") * F.col("x")).alias("q")).collect()}
    mean = [sums.get(i, (0.0, 0.0))[0] / max(n, 1) for i in range(d)]
    spread = [math.sqrt(max(sums.get(i, (0.0, 0.0))[1] / max(n, 1) - mean[i] ** 2, 0)) or 1.0 for i in range(d)]
    means, spreads = F.array(*[F.lit(x) for x in mean]), F.array(*[F.lit(x) for x in spread])
    dense = _dense(cells, d)
    return dense.select("id", F.zip_with(F.zip_with("vec", means, lambda x, m: x - m), spreads, lambda x, s: x / s).alias("vec"))


def hash_normal(*keys: Column) -> Column:
    """A standard normal number that is a function of its keys alone, whatever the partitioning (Box-Muller on two hashes)."""
    unit = lambda salt: (F.shiftrightunsigned(F.xxhash64(*keys, F.lit(salt)), 11).cast("double") + 0.5) / float(1 << 53)
    return F.sqrt(F.lit(-2.0) * F.log(unit(1))) * F.cos(F.lit(2 * math.pi) * unit(2))


def amplified(vectors: DataFrame, times: int, noise: float = 0.05, seed: int = 42) -> DataFrame:
    """``times`` noisy copies of each vector, with ids id * times + copy; noise depends on id, copy and coordinate only."""
    copies = vectors.withColumn("_copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    noisy = F.transform("vec", lambda x, i: x + F.lit(noise) * hash_normal(F.lit(seed), F.col("id"), F.col("_copy"), i))
    return copies.select((F.col("id") * times + F.col("_copy")).alias("id"), noisy.alias("vec"))


def hard_set(spark: SparkSession, n: int = 10_000, d: int = 128, c: float = 4.0, eps: float = 0.01, u: float = 1.0, geometry: str = "isotropic", seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """(base, queries): the query at the origin, point 0 at distance u, all others at (c + eps) u: any error is a failure.

    ``geometry`` of the far points: isotropic, subspace (8 dimensions), axes (signed), positive_axes, cluster (one direction).
    """
    far = (c + eps) * u
    rows = spark.range(n).withColumn("id", F.col("id"))
    dims = F.sequence(F.lit(0), F.lit(d - 1))
    if geometry in ("isotropic", "subspace", "cluster"):
        used = 8 if geometry == "subspace" else d
        point = F.lit(-1).cast("long") if geometry == "cluster" else F.col("id")
        raw = F.transform(dims, lambda i: F.when((i < used) | (F.col("id") == 0), hash_normal(F.lit(seed), F.when(F.col("id") == 0, F.col("id")).otherwise(point), i)).otherwise(F.lit(0.0)))
        shaken = F.transform(raw, lambda x, i: x + F.when(F.lit(geometry == "cluster") & (F.col("id") > 0), F.lit(0.01) * hash_normal(F.lit(seed + 1), F.col("id"), i)).otherwise(F.lit(0.0)))
        out = rows.select("id", shaken.alias("raw"))
    elif geometry in ("axes", "positive_axes"):
        sign = F.when(F.lit(geometry == "axes") & (F.col("id") % (2 * d) >= d), F.lit(-1.0)).otherwise(F.lit(1.0))
        out = rows.select("id", F.transform(dims, lambda i: F.when(F.col("id") % d == i, sign).otherwise(F.lit(0.0))).alias("raw"))
    else:
        raise ValueError("unknown geometry")
    length = F.sqrt(F.aggregate("raw", F.lit(0.0), lambda a, x: a + x * x))
    wanted = F.when(F.col("id") == 0, F.lit(u)).otherwise(F.lit(far))
    base = out.withColumn("_by", wanted / length).select("id", F.transform("raw", lambda x: x * F.col("_by")).alias("vec"))
    return base, spark.createDataFrame([(0, [0.0] * d)], "qid long, qvec array<double>")


def toy_points(spark: SparkSession) -> tuple[DataFrame, DataFrame, np.ndarray]:
    """The worked example: four points, a query at the origin, two directions."""
    # The example's coordinates and directions.
    base = spark.createDataFrame([(1, [1.0, 0.0, 1.0]), (2, [1.0, 1.0, 1.0]), (3, [4.0, 2.0, 3.0]), (4, [9.0, 2.0, 3.0])], "id long, vec array<double>")
    queries = spark.createDataFrame([(0, [0.0, 0.0, 0.0])], "qid long, qvec array<double>")
    return base, queries, np.array([[0.3, -0.4, 0.2], [0.4, -0.7, 0.1]])


def strip_tags(html: Column) -> Column:
    """Text of a page: no scripts, styles, comments or tags."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)\b[^>]*>.*?</\1>|<!--.*?-->", " ")
    return F.regexp_replace(bare, r"<[^>]*>", " ")


def page_vectors(pages: DataFrame) -> DataFrame:
    return bigram_vectors(pages.select("page_id", strip_tags(F.col("html")).alias("text")), "page_id")


def conversation_vectors(conversations: DataFrame) -> DataFrame:
    """A conversation's turns in order as one text."""
    turns = F.array_sort(F.collect_list(F.struct("turn", F.coalesce("text", F.lit("")).alias("text"))))
    whole = conversations.groupBy("conv_id").agg(F.array_join(F.transform(turns, lambda t: t["text"]), "\n").alias("text"))
    return bigram_vectors(whole, "conv_id")


def benchmark_vectors(benchmark: DataFrame) -> DataFrame:
    return bigram_vectors(benchmark, "item_id")
