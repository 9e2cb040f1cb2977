"""Graph construction: windows, counts, frequency filter, half-edges, adjacency bitmaps.

The unit of all later steps is the half-edge (vid, port, nbr, nbr_port, cov): leaving ``vid`` through ``port`` one
enters ``nbr`` through ``nbr_port``. On one strand, port 1 is the out side and port 0 the in side. On two strands a
vertex is the smaller of a k-mer and its reverse complement and ports are the ends of that form.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kmergraph.functions import codec
from kmergraph.operators import superkmers


def clean(reads: DataFrame) -> DataFrame:
    """Reads cut wherever another letter than A, C, G, T stands; upper case."""
    parts = F.split(F.upper("seq"), "[^ACGT]+")
    return reads.select(F.explode(parts).alias("seq")).filter("length(seq) > 0")


def windows(reads: DataFrame, width: int, *keep: str) -> DataFrame:
    """(kmer, *keep): every window; reads shorter than the width give none.

    Positions are exploded, not windows: the substring then stays in generated code.
    """
    at = reads.filter(F.length("seq") >= width).select("seq", *keep, F.explode(F.sequence(F.lit(1), F.length("seq") - (width - 1))).alias("at"))
    return at.select(F.substring("seq", F.col("at"), F.lit(width)).alias("kmer"), *keep)


def kp1_mers(reads: DataFrame, k: int, strands: str = "single") -> DataFrame:
    """(kmer): all (k+1)-mers, in canonical form on two strands."""
    found = windows(reads, k + 1)
    return found if strands == "single" else found.select(codec.canonical("kmer").alias("kmer"))


def _key(k: int, ids: str) -> Column:
    return codec.pack("kmer", k + 1) if ids == "packed" and k <= 31 else F.col("kmer")


def count_kp1(reads: DataFrame, k: int, strands: str = "single", coverage: str = "occurrences", counting: str = "vector", ids: str = "packed", above: int = 0) -> DataFrame:
    """(kp1, cov): (k+1)-mers with their coverage, if it is greater than ``above``.

    counting: ``vector`` deals packed windows by minimizer and counts them in numpy (k <= 31, see :mod:`superkmers`), ``combine`` pre-aggregates on each machine in JVM expressions (one exchange of at most the distinct keys of a task); ``none`` ships every occurrence (the baseline without a combiner); ``minimizer`` ships runs of windows that share
    their smallest m-mer instead of windows, and counts after the exchange.
    coverage: ``occurrences``, or ``reads`` for the number of reads that have the (k+1)-mer.
    """
    if coverage == "occurrences" and counting in ("vector", "minimizer") and ids == "packed" and k <= 31:
        return superkmers.counts(reads, k + 1, strands, above, counting == "vector")
    if coverage == "reads":
        cut = F.transform(F.sequence(F.lit(1), F.length("seq") - k), lambda i: F.substring("seq", i, F.lit(k + 1)))
        if strands == "double":
            plain = cut
            cut = F.transform(plain, codec.canonical)
        found = reads.filter(F.length("seq") > k).select(F.explode(F.array_distinct(cut)).alias("kmer"))
    elif counting == "minimizer":
        found = _by_minimizer(reads, k, strands)
    else:
        found = kp1_mers(reads, k, strands)
    keyed = found.select(_key(k, ids).alias("kp1"))
    if counting == "none":
        keyed = keyed.repartition("kp1")
    return filter_low(keyed.groupBy("kp1").agg(F.count(F.lit(1)).alias("cov")), above)


def window_codes(seqs: list[bytes], width: int, strands: str = "single") -> np.ndarray:
    """Packed codes of all windows of the sequences; other letters and ends break windows."""
    letters, good = superkmers._letters(seqs, width)
    if not len(good):
        return np.empty(0, np.int64)
    return superkmers.codes_at(letters, width, strands)[good].view(np.int64)


MINIMIZER = 9


def _by_minimizer(reads: DataFrame, k: int, strands: str) -> DataFrame:
    """(kmer): windows after an exchange of super-k-mers, so equal windows meet while about two bits a base travel.

    A window's minimizer is its smallest m-mer (canonical on two strands); consecutive windows with one minimizer are
    one super-k-mer.
    """
    m = MINIMIZER
    starts = F.sequence(F.lit(1), F.length("seq") - (m - 1))
    form = codec.canonical if strands == "double" else (lambda x: x)
    mers = reads.filter(F.length("seq") > k).select("seq", F.transform(starts, lambda i: form(F.substring("seq", i, F.lit(m)))).alias("mers"))
    n = F.length("seq") - k
    mins = mers.select("seq", n.alias("n"), F.transform(F.sequence(F.lit(1), n), lambda i: F.array_min(F.slice("mers", i, F.lit(k + 2 - m)))).alias("mins"))
    is_start = lambda i: (i == 1) | (F.get("mins", i - 1) != F.get("mins", i - 2))
    runs = mins.select("seq", "n", "mins", F.filter(F.sequence(F.lit(1), F.col("n")), is_start).alias("at"))
    spans = runs.select(
        F.explode(
            F.transform(
                "at",
                lambda s, j: F.struct(
                    F.get("mins", s - 1).alias("mini"),
                    F.substring("seq", s, F.coalesce(F.get("at", j + 1), F.col("n") + 1) - s + k).alias("seq"),
                ),
            )
        ).alias("x")
    ).select("x.mini", "x.seq")
    return kp1_mers(spans.repartition("mini").select("seq"), k, strands)


def filter_low(edges: DataFrame, theta: int) -> DataFrame:
    """Edges with coverage above ``theta``."""
    return edges.filter(F.col("cov") > theta)


def half_edges(edges: DataFrame, k: int, strands: str = "single", ids: str = "packed") -> DataFrame:
    """(vid, port, nbr, nbr_port, cov): both sides of every edge."""
    if strands == "single":
        if ids == "packed" and k <= 31:
            p, s = codec.prefix("kp1"), codec.suffix("kp1", k)
        else:
            p, s = F.substring("kp1", 1, k), F.substring("kp1", 2, k)
        ends = edges.select(p.alias("p"), F.lit(1).alias("pp"), s.alias("s"), F.lit(0).alias("sp"), "cov")
        twins = F.lit(False)
    else:
        seq = codec.unpack("kp1", k + 1) if ids == "packed" and k <= 31 else F.col("kp1")
        text = edges.select(seq.alias("x"), "cov").select(
            "cov", F.substring("x", 1, k).alias("p"), F.substring("x", 2, k).alias("s"), (F.col("x") == codec.revcomp("x")).alias("palindrome")
        )
        made = text.select(
            "cov", "palindrome", codec.canonical("p").alias("cp"), codec.canonical("s").alias("cs"),
            F.when(F.col("p") == codec.canonical("p"), 1).otherwise(0).alias("pp"),
            F.when(F.col("s") == codec.canonical("s"), 0).otherwise(1).alias("sp"),
        )
        form = (lambda c: codec.pack(c, k)) if ids == "packed" and k <= 31 else F.col
        ends = made.select(form("cp").alias("p"), "pp", form("cs").alias("s"), "sp", "cov", "palindrome")
        twins = F.col("palindrome")
    there = F.struct(F.col("p").alias("vid"), F.col("pp").alias("port"), F.col("s").alias("nbr"), F.col("sp").alias("nbr_port"))
    back = F.struct(F.col("s").alias("vid"), F.col("sp").alias("port"), F.col("p").alias("nbr"), F.col("pp").alias("nbr_port"))
    # an edge that is its own reverse complement has one half only
    both = F.when(twins, F.array(there)).otherwise(F.array(there, back))
    return ends.select(F.explode(both).alias("h"), "cov").select("h.vid", "h.port", "h.nbr", "h.nbr_port", "cov")


def build(reads: DataFrame, k: int, theta: int = 0, strands: str = "single", ids: str = "packed", **counting) -> DataFrame:
    """Half-edges of the filtered graph of reads."""
    if strands == "double" and k % 2 == 0:
        raise ValueError("two strands need an odd k: no k-mer may be its own reverse complement")
    edges = count_kp1(reads, k, strands, ids=ids, above=theta, **counting)
    return half_edges(edges, k, strands, ids)


def adjacency(edges: DataFrame, k: int) -> DataFrame:
    """(vid, in_bits, out_bits, cov): one row a vertex, four-bit maps of bases and eight coverages (in, then out).

    One aggregation of fixed-width buffers: partial vertices merge before and after the one exchange by vertex id.
    """
    first, last = codec.first_base("kp1", k + 1), codec.last_base("kp1")
    out_side = F.struct(codec.prefix("kp1").alias("vid"), (last + 4).alias("slot"))
    in_side = F.struct(codec.suffix("kp1", k).alias("vid"), first.alias("slot"))
    sides = edges.select(F.explode(F.array(out_side, in_side)).alias("x"), "cov").select("x.vid", "x.slot", "cov")
    bit = F.expr("shiftleft(1, slot)")
    merged = sides.groupBy("vid").agg(
        F.bit_or(bit).alias("bits"), *[F.sum(F.when(F.col("slot") == i, F.col("cov"))).alias(f"c{i}") for i in range(8)]
    )
    return merged.select(
        "vid",
        F.col("bits").bitwiseAND(F.lit(15)).cast("int").alias("in_bits"),
        F.shiftright("bits", 4).cast("int").alias("out_bits"),
        F.array(*[F.coalesce(f"c{i}", F.lit(0)) for i in range(8)]).alias("cov"),
    )


def group_edges(lines: DataFrame, src: str, dst: str) -> DataFrame:
    """Vertices with adjacency lists from one edge a line."""
    return lines.groupBy(src).agg(F.array_sort(F.collect_list(dst)).alias("nbrs"))
