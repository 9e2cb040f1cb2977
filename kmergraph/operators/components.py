"""Connected components as star contraction, min-label baselines included.

``components(edges)`` takes (src, dst) pairs of any orderable id type and returns (id, component), where
component is the smallest id reachable. Methods:

* ``star``: alternating large-star and small-star steps; every step is one aggregation and one equi-join on
  edges, the number of rounds is logarithmic on the graphs met in practice. Hubs are spread by AQE's skew join.
* ``doubling``: labels take the minimum of the neighbours' labels and then jump to their label's label.
* ``hashmin``: the naive baseline, one hop a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kmergraph.storage import materialize


def _both_ways(edges: DataFrame) -> DataFrame:
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return edges.select("src", "dst").unionByName(back)


def _fingerprint(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)"))).first())


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One contraction step on edges with src > dst; keeps that order and removes repeats."""
    around = _both_ways(edges) if large else edges
    least = around.groupBy("src").agg(F.min("dst").alias("low")).withColumn("low", F.least("low", "src"))
    joined = around.join(least, "src")
    if large:
        moved = joined.filter("dst > src").select(F.col("dst").alias("src"), F.col("low").alias("dst"))
    else:
        rest = joined.filter("dst <> low").select(F.col("dst").alias("src"), F.col("low").alias("dst"))
        moved = rest.unionByName(least.select("src", F.col("low").alias("dst")))
    return moved.filter("src <> dst").distinct()


def _star_components(edges: DataFrame, log: list | None) -> DataFrame:
    now = materialize(edges.select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).filter("src <> dst").distinct())
    before = _fingerprint(now)
    while before[0]:
        now = materialize(_star(_star(now, large=True), large=False))
        after = _fingerprint(now)
        if log is not None:
            log.append(after[0])
        if after == before:
            break
        before = after
    return now.select(F.col("src").alias("id"), F.col("dst").alias("component"))


def _label_components(edges: DataFrame, jump: bool, log: list | None) -> DataFrame:
    both = materialize(_both_ways(edges).distinct())
    state = materialize(both.select(F.col("src").alias("id")).distinct().withColumn("component", F.col("id")))
    while True:
        heard = both.join(state.withColumnRenamed("id", "dst"), "dst").groupBy("src").agg(F.min("component").alias("heard"))
        moved = state.join(heard.withColumnRenamed("src", "id"), "id", "left")
        new = moved.select("id", F.least("component", "heard").alias("new"), "component")
        if jump:
            far = state.select(F.col("id").alias("new"), F.col("component").alias("far"))
            new = new.join(far, "new", "left").select("id", F.least("new", "far").alias("new"), "component")
        new = materialize(new)
        changed = new.filter("new <> component").count()
        if log is not None:
            log.append(changed)
        state = new.select("id", F.col("new").alias("component"))
        if not changed:
            return state


def components(edges: DataFrame, method: str = "star", log: list | None = None) -> DataFrame:
    """(id, component) of every id in ``edges`` (src, dst); ``log`` collects one count a round."""
    if method == "star":
        ids = _both_ways(edges).select(F.col("src").alias("id")).distinct()
        found = _star_components(edges, log)
        return ids.join(found, "id", "left").select("id", F.coalesce("component", "id").alias("component"))
    if method in ("doubling", "hashmin"):
        return _label_components(edges, method == "doubling", log)
    raise ValueError(f"unknown method {method!r}")
