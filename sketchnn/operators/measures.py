"""Cost and accuracy of searches."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from sketchnn.functions.chi2 import chi2_cdf_col
from sketchnn.operators.baselines.zorder_forest import tree_count
from sketchnn.plans.index import SketchIndex
from sketchnn.plans.planner import index_pages, scan_pages, tightened_fraction


def io_cost(result: DataFrame, d: int, page_words: int, pages_per_block: int = 1) -> DataFrame:
    """(queries, index_pages, points, io): pages read on average, nothing buffered.

    A fetched point is ceil(d / page_words) pages, and a block of the index touched
    ``pages_per_block``; methods that report no blocks have no index.
    """
    blocks = F.coalesce(F.col("blocks_touched"), F.lit(0)) * pages_per_block if "blocks_touched" in result.columns else F.lit(0)
    one = result.groupBy("qid").agg(F.max("points_fetched").alias("points"), F.max(blocks).alias("pages"))
    return one.agg(
        F.count(F.lit(1)).alias("queries"), F.avg("pages").alias("index_pages"), F.avg("points").alias("points"),
        F.avg(F.col("pages") + F.col("points") * math.ceil(d / page_words)).alias("io"),
    )


def overall_ratio(result: DataFrame, truth: DataFrame, k: int | None = None) -> DataFrame:
    """(queries, overall_ratio): mean over ranks of dist / true dist at that rank, then over queries. A true distance of 0 counts 1 if it is met."""
    got = result.select("qid", "rank", "dist")
    want = truth.select("qid", "rank", F.col("dist").alias("true"))
    pairs = want.join(got, ["qid", "rank"])
    if k:
        pairs = pairs.filter(F.col("rank") <= k)
    ratio = F.when(F.col("true") > 0, F.col("dist") / F.col("true")).when(F.col("dist") == 0, F.lit(1.0))
    return pairs.groupBy("qid").agg(F.avg(ratio).alias("r")).agg(F.count("r").alias("queries"), F.avg("r").alias("overall_ratio"))


def recall_at_k(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(queries, recall): share of the true k nearest that were returned."""
    want = truth.filter(F.col("rank") <= k).select("qid", "id")
    hit = want.join(result.filter(F.col("rank") <= k).select("qid", "id").withColumn("hit", F.lit(1)), ["qid", "id"], "left")
    return hit.groupBy("qid").agg(F.avg(F.coalesce("hit", F.lit(0))).alias("r")).agg(F.count(F.lit(1)).alias("queries"), F.avg("r").alias("recall"))


def rank_compliance(result: DataFrame, truth: DataFrame, c: float) -> DataFrame:
    """(rank, share): how often the answer at a rank is within c of the true distance at that rank."""
    want = truth.select("qid", "rank", F.col("dist").alias("true"))
    ok = (F.col("dist") <= F.lit(c) * F.col("true") * (1 + 1e-12)).cast("double")
    return want.join(result.select("qid", "rank", "dist"), ["qid", "rank"]).groupBy("rank").agg(F.avg(ok).alias("share"))


def nn_hit_rate(result: DataFrame, truth: DataFrame) -> DataFrame:
    """(queries, hit_rate): share of queries whose first answer is as near as the nearest."""
    return rank_compliance(result.filter("rank = 1"), truth.filter("rank = 1"), 1.0).select(F.col("share").alias("hit_rate"))


def success_probability(answers: DataFrame, truth: DataFrame, c: float) -> DataFrame:
    """(runs, success): share of (seed, qid) runs whose first answer is within c of the nearest distance. ``answers`` has a seed column."""
    want = truth.filter("rank = 1").select("qid", F.col("dist").alias("true"))
    ok = F.col("dist") <= F.lit(c) * F.col("true") * (1 + 1e-12)
    return answers.filter("rank = 1").join(F.broadcast(want), "qid").agg(F.count(F.lit(1)).alias("runs"), F.avg(ok.cast("double")).alias("success"))


def stop_profile(result: DataFrame) -> DataFrame:
    """(stop_reason, queries, mean_pos): why and where walks ended."""
    return result.filter("rank = 1").groupBy("stop_reason").agg(F.count(F.lit(1)).alias("queries"), F.avg("stop_pos").alias("mean_pos"))


def io_ratio(io: float, n: int, d: int, page_words: int) -> float:
    """A search's pages as a share of a linear scan's."""
    return io / scan_pages(n, d, page_words)


def index_sizes(spark: SparkSession, n: int, d: int, m: int, page_words: int, hashes: int, trees: int | None = None, tree_hashes: int = 19) -> DataFrame:
    """(method, rows, pages) of each method's index, and of the data.

    The forest's trees hold the data in order, so its own copy of the data is taken off.
    """
    trees = trees or tree_count(n, d, page_words)
    data = scan_pages(n, d, page_words)
    rows = [
        ("data", n, float(data)),
        ("sketch", n, index_pages(n, m, page_words)),
        ("collision_counting", n * hashes, n * hashes * 2 / page_words),
        ("zorder_forest", n * trees, trees * (n * tree_hashes / page_words + data) - data),
    ]
    return spark.createDataFrame(rows, "method string, rows long, pages double")


def timed_build(build: Callable[[], DataFrame | SketchIndex]) -> tuple[object, float]:
    """What ``build`` returns and the seconds it took, its tables written."""
    began = time.time()
    out = build()
    if isinstance(out, DataFrame):
        out.write.format("noop").mode("overwrite").save()
    return out, time.time() - began


def spark_cost(df: DataFrame) -> DataFrame:
    """(rows, seconds, read_mb, shuffle_mb, spill_mb, tasks): what Spark did to compute ``df``, from its own stage records."""
    spark = df.sparkSession
    store = spark.sparkContext._jsc.sc().statusStore()
    jvm = spark.sparkContext._jvm

    def totals() -> list[float]:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        stages = store.stageList(jvm.java.util.ArrayList(), False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
        out = [0.0] * 4
        for i in range(stages.size()):
            s = stages.apply(i)
            for k, v in enumerate((s.inputBytes(), s.shuffleWriteBytes(), s.diskBytesSpilled(), s.numCompleteTasks())):
                out[k] += v
        return out

    before, began = totals(), time.time()
    seen = Observation("cost")
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    took = time.time() - began
    read, shuffled, spilled, tasks = (b - a for a, b in zip(before, totals()))
    return spark.createDataFrame([(seen.get["rows"], took, read / 1e6, shuffled / 1e6, spilled / 1e6, int(tasks))], "rows long, seconds double, read_mb double, shuffle_mb double, spill_mb double, tasks long")


def distortion_fit(pairs: DataFrame, m: int) -> DataFrame:
    """(pairs, mean, variance, max_gap): how (sketch distance / distance)^2 of ``pairs(delta2, dist2)`` follows the chi-square law.

    ``max_gap`` is the largest distance between its empirical distribution and the law, over
    1000 equal steps of the latter.
    """
    ratio = pairs.filter("dist2 > 0").select((F.col("delta2") / F.col("dist2")).alias("x"))
    steps = 1000
    placed = ratio.select("x", F.floor(chi2_cdf_col(m, F.col("x")) * steps).alias("bin"))
    binned = placed.groupBy("bin").agg(F.count(F.lit(1)).alias("n"))
    run = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)  # over at most steps + 1 rows
    total = F.sum("n").over(Window.partitionBy())
    gap = binned.select(F.abs(F.sum("n").over(run) / total - (F.col("bin") + 1) / steps).alias("gap")).agg(F.max("gap").alias("max_gap"))
    moments = ratio.agg(F.count(F.lit(1)).alias("pairs"), F.avg("x").alias("mean"), F.var_samp("x").alias("variance"))
    return moments.join(F.broadcast(gap))


def projected_gap_variance(gaps: DataFrame) -> DataFrame:
    """(runs, mean, variance) of the gap of two points' projections over many directions; the variance is their squared distance."""
    return gaps.agg(F.count(F.lit(1)).alias("runs"), F.avg("gap").alias("mean"), F.var_samp("gap").alias("variance"))


def extrapolate_io(points: DataFrame, at: float) -> DataFrame:
    """(slope, intercept, io_at): a line through (x, io) measured at smaller sizes or with fewer trees, read off at ``at``."""
    fit = points.agg(F.regr_slope("io", "x").alias("slope"), F.regr_intercept("io", "x").alias("intercept"))
    return fit.withColumn("io_at", F.col("slope") * F.lit(float(at)) + F.col("intercept"))


def comparison_table(points: DataFrame, page_words: int = 1024, c: float = 4.0, m: int = 6) -> DataFrame:
    """What each method guarantees and costs, as rows, and what the cost's leading terms come to in pages for ``points(n, d)``, one row.

    ``index_pages`` and ``query_pages`` have no constants where the literature gives none.
    """
    # Success probability, index size, query cost and ratios, from the literature.
    rows = [
        ("zorder_forest", "1/2 - 1/e", "O((dn/B)^1.5)", "O((dn/B)^0.5 log_B n)", "c = i^2, i >= 2"),
        ("collision_counting", "1/2 - 1/e", "O(n log n / B) or O(n/B)", "O(n log n / B) or O(n/B)", "c = i^2, i >= 2; false positives O(1/n) or O(1)"),
        ("dual_stop", "1/2 - 1/e", "g2 n", "g1 n worst case, g1 << 1", "c > 1"),
        ("capped", "1/2 - 1/e", "g2 n", "g1 n worst case, g1 << 1", "c > 1"),
        ("tuned_dual_stop", "1/2 - 1/e", "g2 n", "g1 n worst case, g1 << 1", "c > 1"),
        ("confident", "p", "g2 n", "O(n/B)", "c >= 1"),
    ]
    made = points.sparkSession.createDataFrame(rows, "method string, success string, index_size string, query_cost string, ratio string")
    n, data, share = F.col("n").cast("double"), F.col("n") * F.col("d") / F.lit(float(page_words)), index_pages(1, m, page_words)
    forest, counting = F.col("method") == "zorder_forest", F.col("method") == "collision_counting"
    log_n = n * F.log2(n) / F.lit(float(page_words))
    worst = n * share + n * tightened_fraction(m, c) * F.ceil(F.col("d") / page_words)
    index = F.when(forest, F.pow(data, F.lit(1.5))).when(counting, log_n).otherwise(n * share)
    query = F.when(forest, F.sqrt(data) * F.ln(n) / math.log(page_words)).when(counting, log_n).when(F.col("method") == "confident", data).otherwise(worst)
    return points.join(F.broadcast(made)).select(*made.columns, "n", "d", F.round(index, 2).alias("index_pages"), F.round(query, 2).alias("query_pages"))
