"""Vertex types from half-edges: '1' (one neighbour), '1-1' (one on each side), 'm-n' (any other)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def type_of(d0: Column, d1: Column) -> Column:
    return F.when(d0 + d1 == 1, "1").when((d0 == 1) & (d1 == 1), "1-1").otherwise("m-n")


def classify(half_edges: DataFrame) -> DataFrame:
    """(vid, d0, d1, vtype): degrees by port and type of every vertex."""
    degrees = half_edges.groupBy("vid").agg(
        F.count_if(F.col("port") == 0).alias("d0"), F.count_if(F.col("port") == 1).alias("d1")
    )
    return degrees.withColumn("vtype", type_of(F.col("d0"), F.col("d1")))


def classify_contigs(contigs: DataFrame) -> DataFrame:
    """Contigs with ``ctype``: '1-1' between two junctions, '1' if a side is a dead end (isolated ones too)."""
    dangling = F.col("nb_left").isNull() | F.col("nb_right").isNull()
    return contigs.withColumn("ctype", F.when(dangling, "1").otherwise("1-1"))
