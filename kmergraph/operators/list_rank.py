"""List ranking: distance and head of every element of linked lists, by pointer doubling."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kmergraph.operators.superstep import SuperstepLog
from kmergraph.storage import materialize, release


def rank(lists: DataFrame, id_col: str = "id", next_col: str = "next", weight: str | None = None, log: SuperstepLog | None = None) -> DataFrame:
    """(id, head, rank): head is the first element of the list, rank the hops (or weights) from it.

    Pointers are turned towards the head first; finished elements leave the join's probe side.
    """
    w = F.col(weight) if weight else F.lit(1)
    back = lists.filter(F.col(next_col).isNotNull()).select(F.col(next_col).alias("id"), F.col(id_col).alias("prev"), w.cast("long").alias("w"))
    start = lists.select(F.col(id_col).alias("id")).join(back, "id", "left")
    state = materialize(
        start.select("id", F.coalesce("prev", "id").alias("head"), F.coalesce("w", F.lit(0)).alias("rank"), F.col("prev").isNull().alias("done"))
    )
    left = state.filter("NOT done").count()
    while left:
        ahead = state.select(F.col("id").alias("head"), F.col("head").alias("h2"), F.col("rank").alias("r2"), F.col("done").alias("d2"))
        moved = state.filter("NOT done").join(ahead, "head").select(
            "id", F.col("h2").alias("head"), (F.col("rank") + F.col("r2")).alias("rank"), F.col("d2").alias("done")
        )
        most = state.filter("NOT done").groupBy("head").count().agg(F.max("count")).first()[0] if log is not None and log.measures else 1
        new = materialize(state.filter("done").unionByName(moved))
        now = new.filter("NOT done").count()
        if log is not None:
            log.add(now, left, most)
        release(state)
        state = new
        if now == left:
            raise ValueError("the lists contain a cycle")
        left = now
    return state.select("id", "head", "rank")
