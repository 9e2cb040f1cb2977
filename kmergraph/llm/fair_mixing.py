"""Mixing sources to target weights by weighted fair queueing, in DataFrame expressions only.

Documents of a source are shuffled by a hash of their id. Reading a source again and again, each copy of a
document gets a virtual finish time: the source's words up to and with it over the source's target. All copies
are ordered by finish time and taken until the total budget is spent. No document is read more than
``MAX_COPIES`` times, because no target exceeds that many times its source.

Cumulative sums are two-level: exact inside (source, hash range) buckets, and prefix sums over the buckets, so a
source with a third of all rows is spread over all tasks. The cut is found in a histogram of finish times, then
exactly inside the one range that it falls into.

Defined results: null text has size 0 and is never taken; a null source is a source of its own, the last in
order; ties in the shuffle go by id, then size; repeated rows are separate documents; other columns are ignored
by ``plan`` and kept by ``mix``; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kmergraph.llm.common import load, n_words
from kmergraph.storage import materialize

WEIGHTS = (3, 1, 2)
SHARE_PERCENT = 150
MAX_COPIES = 2
SEED = 6
#: Hash ranges a source is cut into for the cumulative sums, and ranges of finish time a unit.
RANGES = 1024
TIMES = 4096


def targets(sources: DataFrame, weights: tuple[int, ...] = WEIGHTS, percent: int = SHARE_PERCENT) -> DataFrame:
    """``sources`` (source, source_size) with ``target``: shares by weight, capped, the excess shared anew.

    All targets are ``least(MAX_COPIES * size, level * weight)`` for one level. With sources in order of the level
    at which each is capped, it is the level left for the first source that isn't capped by it.
    """
    ranked = sources.withColumn("i", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    ranked = ranked.withColumn("weight", F.get(F.array(*map(F.lit, weights)), (F.col("i") % len(weights)).cast("int")))
    ranked = ranked.withColumn("cap", MAX_COPIES * F.col("source_size"))
    fill = Window.orderBy(F.col("cap") / F.col("weight"), "i")
    earlier, whole = fill.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    budget = F.least(F.sum("source_size").over(whole) * percent / 100.0, F.sum("cap").over(whole).cast("double"))
    left = budget - F.coalesce(F.sum("cap").over(earlier), F.lit(0))
    weight_left = F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(earlier), F.lit(0))
    levels = ranked.withColumn("level", left / weight_left)
    open_level = F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.col("level"))
    level = F.min_by(open_level, F.when(open_level.isNotNull(), F.struct(F.col("cap") / F.col("weight"), "i"))).over(whole)
    target = F.when(level.isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), level * F.col("weight")))
    return levels.select("source", "source_size", target.cast("double").alias("target"))


def _key(docs: DataFrame) -> Column:
    """128 bits of a row's whole content: rows with equal keys are repeated rows."""
    columns = [F.col(f"`{c}`") for c, kind in docs.dtypes if not kind.startswith("map")]
    return F.concat_ws("-", *[F.hex(F.xxhash64(F.lit(seed), *columns)) for seed in range(2)])


def plan(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, percent: int = SHARE_PERCENT) -> DataFrame:
    """(doc_id, source, row_key, size, source_size, target, copies): how often the mix takes each document."""
    slim = materialize(
        docs.select(
            "doc_id", "source", _key(docs).alias("row_key"), n_words(F.col("text")).alias("size"),
            F.xxhash64("doc_id", F.lit(SEED)).alias("h"),
        ).withColumn("bucket", F.shiftrightunsigned("h", 64 - RANGES.bit_length() + 1))
    )
    per_bucket = slim.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    before = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = per_bucket.select(
        F.col("source").alias("s"), F.col("bucket").alias("b"), F.coalesce(F.sum("bucket_size").over(before), F.lit(0)).alias("start")
    )
    goal = targets(per_bucket.groupBy("source").agg(F.sum("bucket_size").alias("source_size")), weights, percent)
    goal = goal.withColumnRenamed("source", "g")
    within = Window.partitionBy("source", "bucket").orderBy("h", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    summed = slim.withColumn("upto", F.sum("size").over(within))
    placed = summed.join(starts, F.col("source").eqNullSafe(F.col("s")) & (F.col("bucket") == F.col("b"))).join(
        goal, F.col("source").eqNullSafe(F.col("g"))
    )
    queue = materialize(
        placed.select("doc_id", "source", "row_key", "size", "source_size", "target", "h", (F.col("start") + F.col("upto")).alias("upto"))
    )
    cut = _cut(queue)
    copies = F.lit(0)
    if cut is not None:
        for e in range(MAX_COPIES):
            copies = copies + F.when(_taken(e, cut), 1).otherwise(0)
    return queue.select("doc_id", "source", "row_key", "size", "source_size", "target", copies.cast("int").alias("copies"))


def _finish(epoch: int) -> Column:
    return (F.col("upto") + epoch * F.col("source_size")) / F.col("target")


_ORDER = ("doc_id", "size", "row_key")


def _taken(epoch: int, cut: tuple) -> Column:
    """Whether the copy comes no later than the cut: a lexicographic comparison, with nulls in ids first."""
    finish, rest = cut[0], cut[1:]
    later = F.lit(True)
    for name, value in reversed(list(zip(("h", *_ORDER), rest, strict=True))):
        c = F.col(name)
        less = c < F.lit(value) if value is not None else F.lit(False)
        less = F.coalesce(less, F.lit(value is not None))
        later = less | (c.eqNullSafe(F.lit(value)) & later)
    return (F.col("size") > 0) & F.coalesce((_finish(epoch) < finish) | ((_finish(epoch) == finish) & later), F.lit(False))


def _cut(queue: DataFrame) -> tuple | None:
    """The last copy that the budget still takes: (finish time, hash, id, size, key); None takes nothing."""
    copies = queue.filter("size > 0 AND target > 0").select(
        "h", *_ORDER, F.explode(F.array(*[_finish(e) for e in range(MAX_COPIES)])).alias("finish")
    )
    copies = copies.withColumn("time", F.least(F.floor(F.col("finish") * TIMES), F.lit(2 * TIMES)))
    upto = Window.orderBy("time").rowsBetween(Window.unboundedPreceding, 0)
    histogram = copies.groupBy("time").agg(F.sum("size").alias("n")).withColumn("total", F.sum("n").over(upto))
    goals = queue.groupBy("source").agg(F.first("target").alias("target"))
    budget = goals.agg(F.sum("target")).first()[0]
    if not budget:
        return None
    budget = round(budget, 6)  # whatever the order that targets were summed in
    edge = histogram.filter(F.col("total") > budget).orderBy("time").first()
    last = edge["time"] if edge else 2 * TIMES
    before = edge["total"] - edge["n"] if edge else 0
    here = copies.filter(F.col("time") == last)
    order = Window.orderBy("finish", "h", *_ORDER).rowsBetween(Window.unboundedPreceding, 0)
    running = here.withColumn("total", F.sum("size").over(order) + before)
    fits = running.filter(F.col("total") <= budget) if edge else running
    key = F.struct("finish", "h", *_ORDER)
    found = fits.agg(F.max(key).alias("k")).first()["k"]
    if found is None:
        found = copies.filter(F.col("time") < last).agg(F.max(key).alias("k")).first()["k"]
    return tuple(found) if found else None


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, percent: int = SHARE_PERCENT) -> DataFrame:
    """The documents that the mix takes, in the input's columns, each as often as it is taken."""
    decided = plan(docs, weights, percent).groupBy("row_key").agg(F.sum("copies").alias("copies")).filter("copies > 0")
    # the input's columns travel inside a struct, so that helpers clash with none of them
    rows = docs.select(F.struct("*").alias("row"), _key(docs).alias("row_key"))
    alone = F.row_number().over(Window.partitionBy("row_key").orderBy(F.lit(1)))
    once = rows.join(decided, "row_key").withColumn("nth", alone).filter("nth = 1")
    repeated = once.select("row", F.explode(F.sequence(F.lit(1), "copies")))
    return repeated.select("row.*")


def op6_fair_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many words of each of ``documents`` the mix takes."""
    return plan(load(spark, sf_dir, "documents")).select(
        "doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).cast("long").alias("taken")
    )
