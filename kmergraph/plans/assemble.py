"""The whole assembly: build, then rounds of labelling, merging, bubble filtering and tip removal.

Steps are plain functions on :class:`Graph`, so strategies can leave out, repeat or replace them.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kmergraph.operators import bubbles, graph_build, merge, tips
from kmergraph.operators.labels import label
from kmergraph.operators.superstep import SuperstepLog
from kmergraph.operators.vertex_types import classify
from kmergraph.storage import materialize, release, scratch


@dataclass
class Graph:
    """State between steps: ``half`` are the half-edges among k-mers, ``contigs`` those made so far (None: none yet)."""

    k: int
    half: DataFrame
    contigs: DataFrame | None = None
    strands: str = "single"
    report: list[dict] = field(default_factory=list)

    def nodes(self) -> DataFrame:
        """(vid, seq, cov) of k-mers and contigs."""
        if self.contigs is None:
            return merge.kmer_nodes(self.half, self.k)
        # a k-mer may have no neighbour left but contigs
        own = self.contigs.select(F.col("contig_id").alias("vid"))
        kmers = merge.kmer_nodes(self.all_half_edges().join(own, "vid", "left_anti"), self.k)
        return kmers.unionByName(self.contigs.select(F.col("contig_id").alias("vid"), "seq", "cov"))

    def all_half_edges(self) -> DataFrame:
        """Half-edges among k-mers and contigs: a contig's left side is its port 0."""
        if self.contigs is None:
            return self.half
        side = lambda a, p: self.contigs.filter(F.col(f"nb_{a}").isNotNull()).select(
            F.col("contig_id").alias("vid"), F.lit(p).alias("port"), F.col(f"nb_{a}").alias("nbr"), F.col(f"nb_{a}_port").alias("nbr_port"), "cov"
        )
        own = side("left", 0).unionByName(side("right", 1))
        back = own.select(F.col("nbr").alias("vid"), F.col("nbr_port").alias("port"), F.col("vid").alias("nbr"), F.col("port").alias("nbr_port"), "cov")
        return self.half.unionByName(own).unionByName(back)


Step = Callable[[Graph], Graph]


def merge_step(tip_len: int | None, keep_circular: bool = False, log: SuperstepLog | None = None) -> Step:
    """Label and merge; ambiguous k-mers and the edges among them stay."""

    def step(g: Graph) -> Graph:
        # without contigs the graph's own table is all of them
        half = g.half if g.contigs is None else materialize(g.all_half_edges())
        nodes, types = g.nodes(), classify(half)
        types = materialize(_with_isolated(types, g.contigs))
        labels = materialize(label(half, types, g.strands, log=log, k=g.k))
        made = materialize(merge.contigs(half, g.k, nodes, labels, g.strands, None))
        drop = ((F.col("nb_left").isNull() | F.col("nb_right").isNull()) & (F.col("len") <= F.lit(tip_len))) if tip_len is not None else F.lit(False)
        if keep_circular:
            drop = drop & ~F.col("is_cycle")
        kept = materialize(made.filter(~drop))
        junctions = types.filter("vtype = 'm-n'").select("vid")
        inner = g.half.join(junctions, "vid", "left_semi").join(junctions.withColumnRenamed("vid", "nbr"), "nbr", "left_semi")
        paths, n = made.count(), kept.count()
        g.report.append({"step": "merge", "paths": paths, "dropped": paths - n})
        return replace(g, half=materialize(inner.select("vid", "port", "nbr", "nbr_port", "cov")), contigs=kept)

    return step


def _with_isolated(types: DataFrame, contigs: DataFrame | None) -> DataFrame:
    """Contigs without any neighbour have no half-edge, but are paths of one."""
    if contigs is None:
        return types
    alone = contigs.filter("nb_left IS NULL AND nb_right IS NULL").select(
        F.col("contig_id").alias("vid"), F.lit(0).cast("long").alias("d0"), F.lit(0).cast("long").alias("d1"), F.lit("1").alias("vtype")
    )
    return types.unionByName(alone)


def bubble_step(max_edit: int, **options) -> Step:
    def step(g: Graph) -> Graph:
        gone = materialize(bubbles.pruned(g.contigs, max_edit, strands=g.strands, **options))
        g.report.append({"step": "bubbles", "dropped": gone.count()})
        return replace(g, contigs=materialize(g.contigs.join(gone, "contig_id", "left_anti")))

    return step


def tip_step(tip_len: int, log: SuperstepLog | None = None, method: str = "relay") -> Step:
    def step(g: Graph) -> Graph:
        half, contigs, phases, deleted = tips.remove(g.half, g.contigs, g.k, tip_len, log, method)
        g.report.append({"step": "tips", "phases": phases, "dropped": deleted})
        return replace(g, half=half, contigs=contigs)

    return step


@dataclass
class Strategy:
    """Steps of one round and how often to run them: a number, or ``'fixpoint'``: until a round changes nothing."""

    steps: list[Step]
    rounds: int | str = 2

    def run(self, g: Graph, own: bool = False) -> Graph:
        """The graph after all rounds; with ``own``, the tables of the given one may be deleted on the way."""
        done, paths, given = 0, None, () if own else (g.half, g.contigs)
        while self.rounds == "fixpoint" or done < self.rounds:
            seen = len(g.report)
            for step in self.steps:
                # a step gives back all but the graph it returns, and then the graph it began with
                with scratch(g.half.sparkSession) as keep:
                    new = step(g)
                    for table in (new.half, new.contigs):
                        keep(table)
                for old, now in ((g.half, new.half), (g.contigs, new.contigs)):
                    if old is not None and old is not now and not any(old is x for x in given):
                        release(old)
                g = new
            done += 1
            news = g.report[seen:]
            merged = [r["paths"] for r in news if "paths" in r]
            if self.rounds == "fixpoint" and not any(r["dropped"] for r in news) and merged == paths:
                break
            paths = merged
        return g


def assemble(
    reads: DataFrame, k: int, theta: int = 1, tip_len: int | None = None, max_edit: int = 3, rounds: int | str = 2,
    strands: str = "single", skip: tuple[str, ...] = (), log: SuperstepLog | None = None, tip_method: str = "relay", **counting,
) -> Graph:
    """Assemble reads (seq) into ``Graph.contigs``. ``skip`` leaves out 'bubbles' or 'tips' (ablations)."""
    tip_len = 2 * k if tip_len is None else tip_len
    half = materialize(graph_build.build(reads, k, theta, strands, **counting))
    steps = [merge_step(None if "tips" in skip else tip_len, log=log)]
    if "bubbles" not in skip:
        steps.append(bubble_step(max_edit))
    if "tips" not in skip:
        steps.append(tip_step(tip_len, log, tip_method))
    return Strategy(steps, rounds).run(Graph(k, half, None, strands), own=True)
