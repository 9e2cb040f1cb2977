"""Bubble filtering: of contigs between the same two junctions, low-coverage ones near a kept one are pruned."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kmergraph.functions import codec
from kmergraph.storage import materialize


def keyed(contigs: DataFrame, strands: str = "single", allow_loop: bool = False) -> DataFrame:
    """Contigs between two junctions with their ordered pair (nb1, nb2) and the sequence read from nb1 to nb2.

    On one strand only contigs of one direction are compared, so ``turned`` is part of the key.
    """
    a, b = F.col("nb_left"), F.col("nb_right")
    both = contigs.filter(a.isNotNull() & b.isNotNull() & ((a != b) | F.lit(allow_loop)))
    turned = a > b
    seq = F.when(turned, codec.revcomp("seq")).otherwise(F.col("seq")) if strands == "double" else F.col("seq")
    way = F.lit(False) if strands == "double" else turned
    return both.select("contig_id", F.least(a, b).alias("nb1"), F.greatest(a, b).alias("nb2"), way.alias("turned"), seq.alias("read"), "cov")


def _near(x: Column, y: Column, max_edit: int, min_ratio: float | None, best: Column) -> Column:
    close = F.levenshtein(x["read"], y["read"], max_edit) >= 0
    return close if min_ratio is None else close & (x["cov"] <= min_ratio * best)


def pruned(contigs: DataFrame, max_edit: int, min_ratio: float | None = None, strands: str = "single", method: str = "greedy", allow_loop: bool = False) -> DataFrame:
    """(contig_id) of the contigs that are pruned: in order of falling coverage (ties by sequence), each that is
    within ``max_edit`` of a kept one (and of at most ``min_ratio`` of the group's best coverage, if given).

    ``greedy`` folds each group in one expression; ``pairs`` finds the near pairs by a join on key and length, and
    settles them in rounds: safe for giant groups.
    """
    rows = keyed(contigs, strands, allow_loop)
    key = ["nb1", "nb2", "turned"]
    if method == "pairs":
        return _by_pairs(rows, key, max_edit, min_ratio)
    member = F.struct((-F.col("cov")).alias("minus"), "read", "contig_id", "cov")
    groups = rows.groupBy(*key).agg(F.array_sort(F.collect_list(member)).alias("all")).filter(F.size("all") > 1)
    best = F.get("all", 0)["cov"]
    kept = F.aggregate(
        "all",
        F.slice("all", 1, 0),
        lambda acc, x: F.when(F.exists(acc, lambda y: _near(x, y, max_edit, min_ratio, best)), acc).otherwise(F.concat(acc, F.array(x))),
    )
    folded = groups.select(F.col("all.contig_id").alias("ids"), F.transform(kept, lambda x: x["contig_id"]).alias("kept"))
    return folded.select(F.explode(F.array_except("ids", "kept")).alias("contig_id"))


def _by_pairs(rows: DataFrame, key: list[str], max_edit: int, min_ratio: float | None) -> DataFrame:
    group = Window.partitionBy(*key)
    ranked = rows.withColumn("best", F.max("cov").over(group)).withColumn("size", F.count(F.lit(1)).over(group)).filter("size > 1")
    a, b = ranked.alias("a"), ranked.alias("b")
    before = (F.col("b.cov") > F.col("a.cov")) | ((F.col("b.cov") == F.col("a.cov")) & ((F.col("b.read") < F.col("a.read")) | ((F.col("b.read") == F.col("a.read")) & (F.col("b.contig_id") < F.col("a.contig_id")))))
    same = (F.col("a.nb1") == F.col("b.nb1")) & (F.col("a.nb2") == F.col("b.nb2")) & (F.col("a.turned") == F.col("b.turned"))
    sized = F.abs(F.length("a.read") - F.length("b.read")) <= max_edit
    close = F.levenshtein("a.read", "b.read", max_edit) >= 0
    pairs = a.join(b, same & before & sized & close)
    if min_ratio is not None:
        pairs = pairs.filter(F.col("a.cov") <= min_ratio * F.col("a.best"))
    left = materialize(pairs.select(F.col("a.contig_id").alias("later"), F.col("b.contig_id").alias("earlier")))
    gone: DataFrame | None = None
    while True:
        # earlier ones that are nobody's later are kept, so their later ones go; pairs of those are settled
        laters = left.select(F.col("later").alias("earlier")).distinct()
        sure = left.join(laters, "earlier", "left_anti").select("later").distinct()
        now = materialize(sure.select(F.col("later").alias("contig_id")))
        if not now.count():
            return gone if gone is not None else now
        gone = now if gone is None else gone.unionByName(now)
        rest = left.join(now.select(F.col("contig_id").alias("later")), "later", "left_anti")
        left = materialize(rest.join(now.select(F.col("contig_id").alias("earlier")), "earlier", "left_anti"))


def filter_bubbles(contigs: DataFrame, max_edit: int, **options) -> DataFrame:
    """Contigs without the pruned ones."""
    return contigs.join(pruned(contigs, max_edit, **options), "contig_id", "left_anti")
