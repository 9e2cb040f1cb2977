"""Contig labelling: two-way pointer doubling over ports, with cycles told apart by a stall of unfinished pointers.

State row: (vid, port, tgt, xport, dist, low, done): leaving ``vid`` through ``port``, after ``dist`` hops one is at
``tgt`` and would go on through ``xport``; ``low`` is the smallest id met. Each round joins the unfinished pointers
with the whole state on (tgt, xport): every state row is the target of one pointer at most, so rounds are balanced.
Unfinished *pointers* fall strictly while a path remains, so a round without a fall leaves cycles only.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kmergraph.operators import contract
from kmergraph.operators.components import components
from kmergraph.operators.superstep import SuperstepLog
from kmergraph.operators.vertex_types import classify
from kmergraph.storage import delete, materialize, new_path, release, sweep_shuffles


def contig_ends(half: DataFrame, types: DataFrame | None = None) -> DataFrame:
    """(vid, is_dead_end): unambiguous vertices at an end of a maximal unambiguous path."""
    types = types if types is not None else classify(half)
    junctions = types.filter("vtype = 'm-n'").select(F.col("vid").alias("nbr"), F.lit(True).alias("told"))
    heard = half.join(junctions, "nbr", "left").groupBy("vid").agg(F.bool_or(F.coalesce("told", F.lit(False))).alias("told"))
    plain = types.filter("vtype <> 'm-n'").join(heard, "vid")
    return plain.filter("vtype = '1' OR told").select("vid", (F.col("vtype") == "1").alias("is_dead_end"))


def isolate_paths(half: DataFrame, types: DataFrame) -> DataFrame:
    """Half-edges between unambiguous vertices. A hairpin (a side that meets itself) is a dead end."""
    plain = types.filter("vtype <> 'm-n'").select("vid")
    kept = half.join(plain, "vid", "left_semi").join(plain.withColumnRenamed("vid", "nbr"), "nbr", "left_semi")
    return kept.filter("NOT (vid = nbr AND port = nbr_port)").select("vid", "port", "nbr", "nbr_port")


def _pointers(plain: DataFrame, links: DataFrame) -> DataFrame:
    sides = plain.select("vid", F.explode(F.array(F.lit(0), F.lit(1))).alias("port"))
    joined = sides.join(links, ["vid", "port"], "left")
    return joined.select(
        "vid", "port",
        F.coalesce("nbr", "vid").alias("tgt"),
        F.when(F.col("nbr").isNull(), F.col("port")).otherwise(1 - F.col("nbr_port")).alias("xport"),
        F.when(F.col("nbr").isNull(), 0).otherwise(1).cast("long").alias("dist"),
        F.col("vid").alias("low"),
        F.col("nbr").isNull().alias("done"),
    )


def double_once(state: DataFrame, active: DataFrame | None = None) -> DataFrame:
    """One doubling round of the unfinished pointers (``active``) over the whole state."""
    active = state.filter("NOT done") if active is None else active
    target = state.select(
        F.col("vid").alias("tgt"), F.col("port").alias("xport"), F.col("tgt").alias("t2"), F.col("xport").alias("x2"),
        F.col("dist").alias("d2"), F.col("low").alias("l2"), F.col("done").alias("done2"),
    )
    moved = active.join(target, ["tgt", "xport"]).select(
        "vid", "port", F.col("t2").alias("tgt"), F.col("x2").alias("xport"), (F.col("dist") + F.col("d2")).alias("dist"),
        F.least("low", "l2").alias("low"), F.col("done2").alias("done"),
    )
    return moved


def _resolve(pointers: DataFrame, log: SuperstepLog | None) -> tuple[DataFrame, int]:
    """Double until all pointers are done, or a round finishes none; returns the state and the pointers left."""
    spark, schema = pointers.sparkSession, pointers.schema

    def split(df: DataFrame) -> tuple[str, DataFrame, DataFrame]:
        """Pointers, written apart if they are done, so that the others can be given back in the next round."""
        path = new_path(spark)
        df.write.option("compression", "zstd").partitionBy("done").parquet(path)
        # what made them, and the shuffle files of it
        sweep_shuffles(spark)
        table = spark.read.schema(schema).parquet(path)
        return path, table.filter("done"), table.filter("NOT done")

    path, done, active = split(pointers)
    # finished pointers are written once, in the round that finishes them
    finished = [done]
    left = active.count()
    while left:
        began = time.monotonic()
        most = active.groupBy("tgt").count().agg(F.max("count")).first()[0] if log is not None and log.measures else 1
        last, (path, done, active) = path, split(double_once(reduce(DataFrame.unionByName, finished, active), active))
        delete(spark, f"{last}/done=false")
        now = active.count()
        if log is not None:
            log.add(now, left, most, time.monotonic() - began)
        finished.append(done)
        if now == left:
            break
        left = now
    return reduce(DataFrame.unionByName, finished, active), left


def _cycle_minimum(state: DataFrame, links: DataFrame, members: Callable[[DataFrame], DataFrame], method: str, log: SuperstepLog | None) -> DataFrame:
    """(vid, label) of the vertices on cycles, ``members`` (vid, seg, ...) of (seg, ...) that the pointers are of: the smallest id of the cycle."""
    if method == "doubling":
        while True:
            low = state.filter("NOT done").agg(F.sum(F.xxhash64("vid", "port", "low").cast("decimal(38,0)"))).first()[0]
            new = materialize(double_once(state.filter("NOT done")))
            after = new.agg(F.sum(F.xxhash64("vid", "port", "low").cast("decimal(38,0)"))).first()[0]
            if log is not None:
                log.add(0, 0)
            state = new
            if after == low:
                lows = state.groupBy(F.col("vid").alias("seg")).agg(F.min("low").alias("label"))
                return members(lows).select("vid", "label")
    edges = links.select(F.col("vid").alias("src"), F.col("nbr").alias("dst"))
    found = components(edges, method="star" if method == "components" else method)
    return found.select(F.col("id").alias("vid"), F.col("component").alias("label"))


def label(
    half: DataFrame, types: DataFrame | None = None, strands: str = "single", cycles: str = "doubling", log: SuperstepLog | None = None,
    k: int | None = None, own: DataFrame | None = None,
) -> DataFrame:
    """(vid, end_a, end_b, label, rank, first_port, is_cycle) of every unambiguous vertex.

    ``rank`` counts from the start end; ``first_port`` is the port of the vertex that leads to the start. On one strand
    the start is the end reached through port 0, on two strands the end with the smaller id. A cycle is cut before
    its smallest id, which then is its start and label. With ``k``, paths of packed k-mers (contig ids may be among them)
    are contracted before they are doubled, and then ``own``, the table that the half-edges are of, is given back.
    """
    if not isinstance(half.schema["vid"].dataType, T.LongType) or (k or 0) > 31:
        k = None
    if k is None:
        types = types if types is not None else classify(half)
        plain = types.filter("vtype <> 'm-n'").select("vid")
        links = materialize(isolate_paths(half, types))
        state, left = _resolve(_pointers(plain, links), log)
        both = _both_ends(state.filter("done"))
    else:
        # types are found where segments are; given ones may have vertices without a half-edge besides
        alone = types.filter("d0 = 0 AND d1 = 0").select("vid") if types is not None else None
        segments = contract.contracted(half, alone, k)
        if own is not None:
            release(own)
        state, left = _resolve(contract.pointers(segments), log)
        both = contract.ends(segments, state.filter("done"), k)
    found = _finish(both, strands, False)
    if left:
        # a vertex with one side done is on a path; paths are finished here, so what is left is on cycles
        rings = state.filter("NOT done").select(F.col("vid").alias("seg")).distinct()
        if k is None:
            links = links.join(rings.withColumnRenamed("seg", "vid"), "vid", "left_semi")
            members = lambda lows: lows.withColumnRenamed("seg", "vid")
        else:
            rings = materialize(segments.join(rings, "seg", "left_semi"))
            links = contract.links(rings, k)
            members = lambda lows: contract.members(rings.join(lows, "seg"), k, "label")
        lows = materialize(_cycle_minimum(state, links, members, cycles, log))
        starts = lows.filter("vid = label").select("vid")
        on_cycle = lows.select("vid")
        # cut the half-edges at the start's port 0 and their other halves
        cut = links.join(starts, "vid", "left_semi").filter("port = 0").select(
            "vid", "port", F.col("nbr").alias("o"), F.col("nbr_port").alias("op")
        )
        other = cut.select(F.col("o").alias("vid"), F.col("op").alias("port"))
        gone = cut.select("vid", "port").unionByName(other)
        opened = links.join(gone, ["vid", "port"], "left_anti")
        if k is None:
            both = _both_ends(_resolve(_pointers(on_cycle, opened), log)[0].filter("done"))
        else:
            parts = contract.contracted(opened, on_cycle, k)
            both = contract.ends(parts, _resolve(contract.pointers(parts), log)[0].filter("done"), k)
        found = found.unionByName(_finish(both, "double", True))
    return found


def _both_ends(done: DataFrame) -> DataFrame:
    """(vid, end0, dist0, end1, dist1) of vertices from their two pointers."""
    return done.groupBy("vid").agg(
        F.max(F.when(F.col("port") == 0, F.col("tgt"))).alias("end0"),
        F.max(F.when(F.col("port") == 0, F.col("dist"))).alias("dist0"),
        F.max(F.when(F.col("port") == 1, F.col("tgt"))).alias("end1"),
        F.max(F.when(F.col("port") == 1, F.col("dist"))).alias("dist1"),
    )


def _finish(ends: DataFrame, strands: str, is_cycle: bool) -> DataFrame:
    first = F.lit(0) if strands == "single" else F.when(F.col("end0") <= F.col("end1"), 0).otherwise(1)
    named = ends.withColumn("first_port", first.cast("int"))
    at_0 = F.col("first_port") == 0
    return named.select(
        "vid",
        F.when(at_0, F.col("end0")).otherwise(F.col("end1")).alias("end_a"),
        F.when(at_0, F.col("end1")).otherwise(F.col("end0")).alias("end_b"),
        F.least("end0", "end1").alias("label"),
        F.when(at_0, F.col("dist0")).otherwise(F.col("dist1")).alias("rank"),
        "first_port",
        F.lit(is_cycle).alias("is_cycle"),
    )


def _starts(half: DataFrame, types: DataFrame | None) -> tuple[DataFrame, DataFrame]:
    """(vid) where paths start on one strand, and (vid, nbr): the links out of unambiguous vertices."""
    types = types if types is not None else classify(half)
    links = materialize(isolate_paths(half, types).filter("port = 1").select("vid", "nbr"))
    plain = types.filter("vtype <> 'm-n'").select("vid")
    return plain.join(links.select(F.col("nbr").alias("vid")), "vid", "left_anti"), links


def linear_walk(half: DataFrame, types: DataFrame | None = None, log: SuperstepLog | None = None) -> DataFrame:
    """(vid, end_a, rank): the baseline that grows every path by one hop a superstep, from its in-side end (one strand)."""
    starts, links = _starts(half, types)
    spark = half.sparkSession
    path = new_path(spark)
    front = starts.select("vid", F.col("vid").alias("end_a"), F.lit(0).cast("long").alias("rank"))
    schema, hop = front.schema, 0
    while True:
        # every hop is appended to one table, so the plan stays as it is however long the paths are
        front.write.parquet(f"{path}/hop={hop}")
        front = spark.read.schema(schema).parquet(f"{path}/hop={hop}")
        n = front.count()
        if log is not None and hop:
            log.add(n, n, 1)
        if not n:
            return spark.read.schema(T.StructType([*schema.fields, T.StructField("hop", T.IntegerType())])).parquet(path).drop("hop")
        front = front.join(links, "vid").select(F.col("nbr").alias("vid"), "end_a", (F.col("rank") + 1).alias("rank"))
        hop += 1


def recursive_walk(half: DataFrame, types: DataFrame | None = None, most: int = 1000) -> DataFrame:
    """(vid, end_a, rank): the same walk as one recursive SQL query; paths beyond ``most`` hops are an error."""
    starts, links = _starts(half, types)
    return half.sparkSession.sql(
        f"""WITH RECURSIVE walk(vid, end_a, rank) MAX RECURSION LEVEL {int(most)} AS (
          SELECT vid, vid, 0L FROM {{starts}}
          UNION ALL SELECT l.nbr, w.end_a, w.rank + 1L FROM walk w JOIN {{links}} l ON l.vid = w.vid)
        SELECT vid, end_a, rank FROM walk""",
        starts=materialize(starts), links=links,
    )
