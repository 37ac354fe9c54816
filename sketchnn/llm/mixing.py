"""Mixing sources to target weights by capped water-filling.

Every source asks for its weight's share of the budget; one that would pass ``max_epochs``
times its size is clamped there and the excess goes to the others by weight, until none
is above. A source's target over its size is its number of epochs: each document is
repeated the whole number of times, and the fraction takes documents in a seeded hash
order until the source's remaining words are met, so a source misses its target by less
than one document. Rows that tie in the hash (same id and size) are counted, and only as
many of them taken as the remaining words ask for.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.llm.columns import free_name
from sketchnn.plans.storage import materialize

#: Hex digits of the hash that name a bucket in the search for a source's cut-off.
BUCKET_DIGITS = 3
#: A table of sources up to so many rows is broadcast; beyond it the join is left to AQE.
BROADCAST_SOURCES = 100_000


def word_count(text: Column) -> Column:
    """Number of runs of anything but space and \\t..\\r; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def cycled_weights(sources: DataFrame, source: str, weights: tuple[int, ...]) -> DataFrame:
    """Give the sources, by code point with null last, the weights in turn."""
    order = Window.orderBy(F.col(source).asc_nulls_last())
    listed = F.array(*[F.lit(w) for w in weights])
    return sources.withColumn("weight", F.element_at(listed, (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int")).cast("long"))


def water_fill(sources: DataFrame, max_epochs: int, budget: Column | None = None) -> DataFrame:
    """Targets for rows of (source_size, weight): adds ``source_size`` * epochs as ``target``.

    Ordered by size over weight, the clamped sources are a prefix: one is clamped if its
    cap is below its share of what the earlier ones leave. So one running sum replaces the
    rounds of redistribution. All sums are of integers; each target is one product and one
    division. A source of size 0 gets target 0; without ``budget`` it is the sum of sizes.
    """
    cap = F.col("source_size") * F.lit(max_epochs)
    order = Window.orderBy((F.col("source_size") / F.col("weight")).asc(), F.col("_rank"))
    before, everything = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    ranked = sources.withColumn("_rank", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    left = ranked.select(
        "*", cap.alias("_cap"),
        (budget if budget is not None else F.sum("source_size").over(everything)).alias("_budget"),
        F.sum("weight").over(everything).alias("_weights"),
        F.coalesce(F.sum(cap).over(before), F.lit(0)).alias("_cap_before"),
        F.coalesce(F.sum("weight").over(before), F.lit(0)).alias("_weight_before"),
    )
    wide = lambda c: F.col(c).cast("decimal(18,0)")
    clamped = wide("_cap") * (wide("_weights") - wide("_weight_before")) < (wide("_budget") - wide("_cap_before")) * wide("weight")
    # Once one source is not clamped, none after it is.
    flagged = left.withColumn("_in", F.min(F.when(clamped, 1).otherwise(0)).over(order.rowsBetween(Window.unboundedPreceding, 0)) == 1)
    level = flagged.select(
        "*",
        F.coalesce(F.sum(F.when(F.col("_in"), F.col("_cap"))).over(everything), F.lit(0)).alias("_taken"),
        F.coalesce(F.sum(F.when(F.col("_in"), F.col("weight"))).over(everything), F.lit(0)).alias("_used"),
    )
    share = ((F.col("_budget") - F.col("_taken")) * F.col("weight")).cast("double") / (F.col("_weights") - F.col("_used")).cast("double")
    target = F.when(F.col("_in"), F.col("_cap").cast("double")).otherwise(F.least(share, F.col("_cap").cast("double")))
    kept = [c for c in sources.columns]
    return level.withColumn("target", target).select(*kept, "target")


def _order_hash(seed: int) -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.col("size")).cast("binary"))


def sizes(docs: DataFrame) -> DataFrame:
    """(doc_id, source, size) of each row: all that the plan reads of the documents."""
    return docs.select("doc_id", "source", word_count(F.col("text")).alias("size"))


def plan_mix(sized: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_epochs: int = 3, seed: int = 7) -> DataFrame:
    """One row per source of (doc_id, source, size) rows: its size, weight, target, whole epochs, the last hash that gets one more copy, how many rows bear that hash and how many of them get it.

    Sums by (source, hash bucket) find the bucket in which the source's fraction is met;
    only that bucket's rows are then put in order, so no source meets in one task.
    Rows that tie in the hash are counted, never listed.
    """
    hashed = sized.select("source", "size", _order_hash(seed).alias("_hash")).withColumn("_bucket", F.substring("_hash", 1, BUCKET_DIGITS))
    by_bucket = hashed.groupBy("source", "_bucket").agg(F.sum("size").alias("_words"))
    sources = by_bucket.groupBy("source").agg(F.sum("_words").cast("long").alias("source_size"))
    targets = water_fill(cycled_weights(sources, "source", weights), max_epochs)
    epochs = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    wanted = targets.withColumn("whole", F.floor(epochs).cast("long"))
    wanted = wanted.withColumn("_rest", F.greatest(F.lit(0.0), F.col("target") - (F.col("whole") * F.col("source_size")).cast("double")))
    # The bucket in which the running sum passes what is wanted beyond the whole epochs.
    run = Window.partitionBy("source").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = by_bucket.withColumn("_start", F.coalesce(F.sum("_words").over(run), F.lit(0)))
    rest = wanted.select(F.col("source").alias("_source"), "_rest")
    crossing = starts.join(rest, starts["source"].eqNullSafe(rest["_source"])).filter(
        (F.col("_start") < F.col("_rest")) & (F.col("_start") + F.col("_words") >= F.col("_rest"))
    ).select("_source", F.col("_bucket").alias("_at"), "_start", "_rest")
    inside = hashed.join(crossing, hashed["source"].eqNullSafe(F.col("_source")) & (hashed["_bucket"] == F.col("_at")))
    # Within it: the last hash whose documents begin before the quota is met.
    step = inside.groupBy("_source", "_hash").agg(F.sum("size").alias("_words"), F.count(F.lit(1)).alias("_rows"), F.first("_start").alias("_start"), F.first("_rest").alias("_rest"))
    upto = Window.partitionBy("_source").orderBy("_hash").rowsBetween(Window.unboundedPreceding, -1)
    begin = F.col("_start") + F.coalesce(F.sum("_words").over(upto), F.lit(0))
    cut = step.withColumn("_begin", begin).filter(F.col("_begin") < F.col("_rest")).groupBy("_source").agg(F.max(F.struct("_hash", "_rows", "_words", "_begin", "_rest")).alias("_at"))
    last = F.col("_at")
    # Alike rows are of one size: so many begin before the quota is met.
    asked = F.when(last["_words"] > 0, F.least(last["_rows"], F.ceil((last["_rest"] - last["_begin"]) / (last["_words"] / last["_rows"])))).otherwise(last["_rows"])
    out = wanted.join(cut, wanted["source"].eqNullSafe(cut["_source"]), "left")
    return out.select(wanted["source"], "source_size", "weight", "target", "whole", last["_hash"].alias("cut_off"), last["_rows"].alias("ties"), asked.cast("long").alias("tied_taken"))


def apply_plan(sized: DataFrame, plan: DataFrame, seed: int = 7) -> DataFrame:
    """``sized`` (any rows with doc_id, source, size) with source_size, target and copies.

    ``plan`` has one row per source and is broadcast only after its rows are counted. Where
    a source's last hash is borne by more rows than it takes, those rows alone are written
    and numbered, within the partitions they come in, as they may be a third of all.
    """
    own = sized.columns
    p_source, whole, cut, ties, take, mark, n, part, row = (free_name(sized, c) for c in ("_p_source", "_whole", "_cut", "_ties", "_take", "_mark", "_n", "_part", "_row"))
    side = plan.select(F.col("source").alias(p_source), "source_size", "target", F.col("whole").alias(whole), F.col("cut_off").alias(cut), F.col("ties").alias(ties), F.col("tied_taken").alias(take))
    few = plan.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES
    joined = sized.join(F.broadcast(side) if few else side, F.col("source").eqNullSafe(F.col(p_source))).withColumn(mark, _order_hash(seed))
    names = [*[f"`{c}`" for c in own], "source_size", "target"]
    more = F.when(F.col(mark) <= F.col(cut), 1).otherwise(0)
    split = F.coalesce((F.col(mark) == F.col(cut)) & (F.col(take) < F.col(ties)), F.lit(False))
    if plan.filter("tied_taken < ties").isEmpty():
        return joined.select(*names, (F.col(whole) + more).cast("long").alias("copies"))
    plain = joined.filter(~split).select(*names, (F.col(whole) + more).cast("long").alias("copies"))
    row_id = F.monotonically_increasing_id()
    tied = materialize(joined.filter(split).withColumn(row, row_id).withColumn(part, F.shiftright(row, 33)), "mix-ties")
    before = Window.partitionBy(p_source).orderBy(part).rowsBetween(Window.unboundedPreceding, -1)  # a row a partition
    starts = tied.groupBy(p_source, part).agg(F.count(F.lit(1)).alias(n)).select(F.col(p_source).alias("_s"), F.col(part).alias("_q"), F.coalesce(F.sum(n).over(before), F.lit(0)).alias(n))
    placed = tied.join(starts, F.col(p_source).eqNullSafe(F.col("_s")) & (F.col(part) == F.col("_q")))
    place = F.row_number().over(Window.partitionBy(p_source, part).orderBy(row)) + F.col(n)
    dealt = placed.withColumn(n, place).select(*names, (F.col(whole) + F.when(F.col(n) <= F.col(take), 1).otherwise(0)).cast("long").alias("copies"))
    return plain.unionByName(dealt)


def mix(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_epochs: int = 3, seed: int = 7) -> DataFrame:
    """``docs`` with ``size``, its source's ``source_size`` and ``target``, and ``copies`` of each row the mix takes.

    Columns of these names in ``docs`` are replaced. Null texts have size 0; null is a
    source like any other; an empty table gives an empty result. No document is taken
    more than ``max_epochs`` times; reruns agree. Texts are read twice and never shuffled.
    """
    docs = docs.drop("size", "source_size", "target", "copies")
    plan = materialize(plan_mix(materialize(sizes(docs), "mix-sizes"), weights, max_epochs, seed), "mix-plan")
    return apply_plan(docs.withColumn("size", word_count(F.col("text"))), plan, seed)


def mix_report(docs: DataFrame) -> DataFrame:
    """Digest of the mix: words taken of each document, repeats counted."""
    sized = materialize(sizes(docs), "mix-sizes")
    mixed = apply_plan(sized, materialize(plan_mix(sized), "mix-plan"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def repeat_rows(mixed: DataFrame, columns: list[str]) -> DataFrame:
    """The mix as rows: each taken document as often as ``copies`` says."""
    return mixed.filter("copies > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select(*columns)
