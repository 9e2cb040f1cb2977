"""Superstep programs on DataFrames: vertex state, combined messages, vote to halt, and a cost log.

A program is declared, not executed per vertex: each superstep is one aggregation of the messages by destination
(partial combine before the exchange), one equi-join with the state, and projections. The driver reads one row of
counts a round; the state is cut off its lineage through the shared folder.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kmergraph.storage import materialize, release


@dataclass
class VertexProgram:
    """``init(vertices)`` gives the state (id, ..., active); ``send(state, edges)`` gives (dst, payload) messages of
    active vertices; ``combine`` merges the payloads of a destination; ``update`` maps the joined state, with ``msg``
    (null: none), to new column values and ``active``. A message re-activates a halted vertex: ``update`` sees it."""

    init: Callable[[DataFrame], DataFrame]
    send: Callable[[DataFrame, DataFrame], DataFrame]
    combine: Callable[[Column], Column]
    update: dict[str, Column]


@dataclass
class SuperstepLog:
    """One row a superstep: (job, step, active, messages, max_per_vertex, seconds)."""

    job: str = ""
    #: Whether operators count the messages of the busiest vertex (an aggregation a round) or leave its bound, 1.
    measures: bool = False
    rows: list[tuple] = field(default_factory=list)

    def add(self, active: int, messages: int, max_per_vertex: int = 0, seconds: float = 0.0) -> None:
        self.rows.append((self.job, len(self.rows) + 1, active, messages, max_per_vertex, seconds))

    @property
    def supersteps(self) -> int:
        return len(self.rows)

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.rows, "job string, step int, active long, messages long, max_per_vertex long, seconds double")


def partitioned(df: DataFrame, key: str, n: int | None = None) -> DataFrame:
    """Rows hashed by id, as vertices are dealt to machines."""
    return df.repartition(n, key) if n else df.repartition(key)


def map_reduce(df: DataFrame, mapped: list[Column], key: str, reduced: list[Column]) -> DataFrame:
    """One map and one reduce: a projection (explodes allowed), an exchange by key, an aggregation."""
    return df.select(*mapped).groupBy(key).agg(*reduced)


def run(vertices: DataFrame, edges: DataFrame, program: VertexProgram, max_supersteps: int = 1000, job: str = "") -> tuple[DataFrame, SuperstepLog]:
    """Run until every vertex has halted and no message is pending."""
    log = SuperstepLog(job)
    state = materialize(program.init(vertices))
    columns = [c for c in state.columns if c != "id"]
    for _ in range(max_supersteps):
        began = time.monotonic()
        sent = program.send(state.filter("active"), edges)
        inbox = sent.groupBy("dst").agg(program.combine(F.col("payload")).alias("msg"), F.count(F.lit(1)).alias("n_msg"))
        joined = state.withColumn("active", F.lit(False)).join(inbox.withColumnRenamed("dst", "id"), "id", "left")
        new = materialize(joined.select("id", *[program.update.get(c, F.col(c)).alias(c) for c in columns], "n_msg"))
        active, messages, most = new.agg(F.count_if("active"), F.sum("n_msg"), F.max("n_msg")).first()
        log.add(active, messages or 0, most or 0, time.monotonic() - began)
        release(state)
        state = new.drop("n_msg")
        if not active:
            break
    return state, log


def check_balanced(log: SuperstepLog, n: int, max_degree: int, factor: float = 4.0) -> dict[str, bool]:
    """Whether a logged run kept within the bounds for balanced programs: messages per vertex and supersteps."""
    bound = factor * (math.log2(max(2, n)) + 1)
    return {
        "linear_messages_per_vertex": all(r[4] <= factor * max(1, max_degree) for r in log.rows),
        "logarithmic_supersteps": log.supersteps <= bound,
    }


def check_overall_linear(log: SuperstepLog, n: int, m: int, factor: float = 4.0) -> dict[str, bool]:
    """Whether the totals of every superstep are linear in the graph, and the supersteps logarithmic."""
    return {
        "linear_messages": all(r[3] <= factor * (n + m) for r in log.rows),
        "logarithmic_supersteps": log.supersteps <= factor * (math.log2(max(2, n)) + 1),
    }
