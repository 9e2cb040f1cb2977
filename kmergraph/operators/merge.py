"""Contig merging: members of a label are stitched in rank order into one sequence.

A node is a k-mer or an earlier contig: (vid, seq, cov); neighbours overlap by k - 1 letters. The first piece is
whole, each later one gives what follows its first k - 1 letters. Very long contigs are stitched in segments of
``segment`` members first, so no task holds more than a segment and the contig's text.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kmergraph.functions import codec
from kmergraph.operators.labels import label as label_vertices
from kmergraph.operators.vertex_types import classify

SEGMENT = 4096


def kmer_nodes(half: DataFrame, k: int) -> DataFrame:
    """(vid, seq, cov) of the graph's k-mers; packed ids are unpacked, string ids are their sequence."""
    ids = half.select("vid").distinct()
    packed = isinstance(half.schema["vid"].dataType, T.LongType)
    seq = codec.unpack("vid", k) if packed else F.col("vid")
    return ids.select("vid", seq.alias("seq"), F.lit(None).cast("long").alias("cov"))


def _members(labels: DataFrame, nodes: DataFrame, half: DataFrame, types: DataFrame, k: int) -> DataFrame:
    """(label, rank, vid, piece, cov, cov_inner, ends): what a node gives to its contig."""
    junctions = types.filter("vtype = 'm-n'").select(F.col("vid").alias("nbr"), F.lit(True).alias("junction"))
    sides = half.join(junctions, "nbr", "left").groupBy("vid").agg(
        F.min("cov").alias("edge_cov"),
        F.min(F.when(F.col("junction").isNull(), F.col("cov"))).alias("inner_cov"),
        *[
            F.max(F.when((F.col("port") == p) & F.col("junction"), F.struct(F.col("nbr").alias("id"), F.col("nbr_port").alias("port")))).alias(f"out{p}")
            for p in (0, 1)
        ],
    )
    joined = labels.join(nodes, "vid").join(sides, "vid", "left")
    turned = F.when(F.col("first_port") == 0, F.col("seq")).otherwise(codec.revcomp("seq"))
    piece = F.when(F.col("rank") == 0, turned).otherwise(F.substring(turned, F.lit(k), F.length("seq")))
    near = F.when(F.col("first_port") == 0, F.col("out0")).otherwise(F.col("out1"))
    far = F.when(F.col("first_port") == 0, F.col("out1")).otherwise(F.col("out0"))
    return joined.select(
        "label", "rank", "vid", "is_cycle", piece.alias("piece"), F.least("cov", "edge_cov").alias("cov"),
        F.least("cov", "inner_cov").alias("cov_inner"), near.alias("near"), far.alias("far"),
    )


def _stitched(members: DataFrame, method: str, segment: int) -> DataFrame:
    """(label, seq, cov, cov_inner, left, right, low, n, is_cycle)."""
    # of the two junction sides, the start's near one and the last member's far one are the contig's
    rest = [
        F.min("cov").alias("cov"), F.min("cov_inner").alias("cov_inner"), F.min("vid").alias("low"),
        F.count(F.lit(1)).alias("n"), F.bool_or("is_cycle").alias("is_cycle"),
        F.min_by("near", "rank").alias("left"), F.max_by("far", "rank").alias("right"),
    ]
    if method == "walk":
        whole = members.groupBy("label").applyInPandas(
            lambda pdf: pd.DataFrame({"label": pdf["label"].iloc[:1], "seq": ["".join(pdf.sort_values("rank")["piece"])]}),
            T.StructType([T.StructField("label", members.schema["label"].dataType), T.StructField("seq", T.StringType())]),
        )
        return members.groupBy("label").agg(*rest).join(whole, "label")
    pieces = F.array_sort(F.collect_list(F.struct("rank", "piece")))
    part = members.groupBy("label", F.floor(F.col("rank") / segment).alias("part")).agg(
        pieces.alias("pieces"), F.min("cov").alias("cov"), F.min("cov_inner").alias("cov_inner"), F.min("vid").alias("vid"),
        F.count(F.lit(1)).alias("n"), F.bool_or("is_cycle").alias("is_cycle"),
        F.min_by("near", "rank").alias("near"), F.max_by("far", "rank").alias("far"),
    )
    joined = part.select("*", F.array_join("pieces.piece", "").alias("text")).drop("pieces")
    return joined.groupBy("label").agg(
        F.array_sort(F.collect_list(F.struct("part", "text"))).alias("texts"), F.min("cov").alias("cov"), F.min("cov_inner").alias("cov_inner"),
        F.min("vid").alias("low"), F.sum("n").alias("n"), F.bool_or("is_cycle").alias("is_cycle"),
        F.min_by("near", "part").alias("left"), F.max_by("far", "part").alias("right"),
    ).withColumn("seq", F.array_join("texts.text", "")).drop("texts")


def contigs(
    half: DataFrame, k: int, nodes: DataFrame | None = None, labels: DataFrame | None = None, strands: str = "single",
    tip_len: int | None = None, method: str = "expressions", segment: int = SEGMENT, keep_circular: bool = False,
) -> DataFrame:
    """(contig_id, seq, len, cov, cov_inner, nb_left, nb_left_port, nb_right, nb_right_port, is_cycle).

    With ``tip_len``, a contig with a dead end that is no longer than it is not put out (``keep_circular`` exempts
    cycles). ``method='walk'`` is the baseline that stitches in pandas.
    """
    types = classify(half)
    nodes = nodes if nodes is not None else kmer_nodes(half, k)
    labels = labels if labels is not None else label_vertices(half, None, strands, k=k)
    made = _stitched(_members(labels, nodes, half, types, k), method, segment)
    packed = isinstance(half.schema["vid"].dataType, T.LongType)
    cid = codec.contig_id_min("low") if packed else F.when(F.col("low").startswith("c"), F.col("low")).otherwise(F.concat(F.lit("c"), "low"))
    seq, left, right = F.col("seq"), F.col("left"), F.col("right")
    if strands == "double":
        flip = codec.revcomp("seq") < F.col("seq")
        seq, left, right = F.when(flip, codec.revcomp("seq")).otherwise(seq), F.when(flip, right).otherwise(left), F.when(flip, F.col("left")).otherwise(right)
    out = made.select(
        cid.alias("contig_id"), seq.alias("seq"), F.length("seq").alias("len"), "cov", "cov_inner",
        left["id"].alias("nb_left"), left["port"].alias("nb_left_port"),
        right["id"].alias("nb_right"), right["port"].alias("nb_right_port"), "is_cycle",
    )
    if tip_len is None:
        return out
    dangling = (F.col("nb_left").isNull() | F.col("nb_right").isNull()) & (F.col("len") <= tip_len)
    exempt = F.col("is_cycle") if keep_circular else F.lit(False)
    return out.filter(~dangling | exempt)
