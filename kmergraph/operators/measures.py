"""Quality and cost measures of graphs and contigs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from kmergraph.operators.components import components
from kmergraph.operators.graph_build import count_kp1, half_edges, windows
from kmergraph.operators.vertex_types import classify
from kmergraph.storage import materialize, sweep_shuffles


def timed(fn: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds and rows of a query run to a sink that keeps nothing."""
    began = time.monotonic()
    seen = Observation()
    fn().observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    return time.monotonic() - began, seen.get["rows"]


def stage_metrics(spark: SparkSession) -> dict[str, int]:
    """Shuffle bytes and records written by all finished stages, from the status store."""
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None)
    rows = [stages.apply(i) for i in range(stages.size())]
    return {"shuffle_bytes": sum(s.shuffleWriteBytes() for s in rows), "shuffle_records": sum(s.shuffleWriteRecords() for s in rows)}


def basic(contigs: DataFrame) -> DataFrame:
    """(n_contigs, total_len, longest, mean_len, gc)."""
    gc = F.length(F.regexp_replace("seq", "[^GC]", ""))
    return contigs.agg(
        F.count(F.lit(1)).alias("n_contigs"), F.coalesce(F.sum("len"), F.lit(0)).alias("total_len"), F.max("len").cast("long").alias("longest"),
        F.avg("len").alias("mean_len"), (F.sum(gc) / F.sum("len")).alias("gc"),
    )


def nx(contigs: DataFrame, x: int = 50, genome_len: int | None = None) -> DataFrame:
    """(nx, lx): length such that contigs at least as long hold x percent of the total (or of the genome).

    Contigs are summed by length first, so the ordered window runs over distinct lengths only.
    """
    by_len = contigs.groupBy("len").agg(F.count(F.lit(1)).alias("n"))
    longer = Window.orderBy(F.col("len").desc()).rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy()
    run = by_len.withColumn("upto", F.sum(F.col("len") * F.col("n")).over(longer)).withColumn("count", F.sum("n").over(longer))
    total = F.lit(genome_len) if genome_len else F.sum(F.col("len") * F.col("n")).over(whole)
    goal = run.withColumn("goal", total * x / 100.0).filter("upto >= goal")
    over = F.ceil((F.col("upto") - F.col("goal")) / F.col("len")).cast("long")
    return goal.agg(F.max("len").cast("long").alias("nx"), F.min_by(F.col("count") - F.greatest(over - 1, F.lit(0)), -F.col("len")).alias("lx"))


def genome_fraction(contigs: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(true_kmers, found_kmers, wrong_kmers): (k+1)-mers of the truth (seq), those in contigs, and those only in contigs."""
    t = windows(truth, k + 1).distinct().withColumn("t", F.lit(1))
    c = windows(contigs, k + 1).select("kmer").distinct().withColumn("c", F.lit(1))
    return t.join(c, "kmer", "full_outer").agg(
        F.count("t").alias("true_kmers"), F.count_if(F.col("t").isNotNull() & F.col("c").isNotNull()).alias("found_kmers"),
        F.count_if(F.col("t").isNull()).alias("wrong_kmers"),
    )


def wrong_contigs(contigs: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """Contigs with a (k+1)-mer that the truth lacks."""
    t = windows(truth, k + 1).distinct()
    wrong = windows(contigs, k + 1, "contig_id").join(t, "kmer", "left_anti").select("contig_id").distinct()
    return contigs.join(wrong, "contig_id", "left_semi")


def precision_recall(edges: DataFrame, truth: DataFrame) -> DataFrame:
    """(precision, recall) of edges (kmer) against true ones (kmer)."""
    e, t = edges.select("kmer").distinct().withColumn("e", F.lit(1)), truth.select("kmer").distinct().withColumn("t", F.lit(1))
    both = F.count_if(F.col("e").isNotNull() & F.col("t").isNotNull())
    return e.join(t, "kmer", "full_outer").agg((both / F.count("e")).alias("precision"), (both / F.count("t")).alias("recall"))


def k_diagnostic(reads: DataFrame, ks: list[int], theta: int = 0) -> DataFrame:
    """(k, reads_lost, n_vertices, share_ambiguous) for each k: larger k has fewer ambiguous vertices but loses reads."""
    out = None
    for k in ks:
        types = classify(half_edges(count_kp1(reads, k, above=theta), k))
        row = types.agg(F.lit(k).alias("k"), F.count(F.lit(1)).alias("n_vertices"), (F.count_if(F.col("vtype") == "m-n") / F.count(F.lit(1))).alias("share_ambiguous"))
        lost = reads.agg(F.count_if(F.length("seq") <= k).alias("reads_lost"))
        row = materialize(row.join(lost))
        sweep_shuffles(reads.sparkSession)
        out = row if out is None else out.unionByName(row)
    return out.select("k", "reads_lost", "n_vertices", "share_ambiguous")


def euler_check(half: DataFrame) -> DataFrame:
    """(n_unbalanced, n_components): an Eulerian path exists with at most 2 unbalanced vertices in 1 component."""
    degrees = half.groupBy("vid").agg(F.sum(F.when(F.col("port") == 1, F.col("cov")).otherwise(-F.col("cov"))).alias("d"))
    parts = components(half.select(F.col("vid").alias("src"), F.col("nbr").alias("dst"))).agg(F.count_distinct("component").alias("n_components"))
    return degrees.agg(F.count_if(F.col("d") != 0).alias("n_unbalanced")).join(parts)


def coverage_histogram(edges: DataFrame) -> DataFrame:
    return edges.groupBy("cov").agg(F.count(F.lit(1)).alias("n"))


def type_histogram(half: DataFrame) -> DataFrame:
    return classify(half).groupBy("vtype").agg(F.count(F.lit(1)).alias("n"))
