"""Headline timings: one JSON line. BENCH_SF_DIR names the tables, BENCH_CPUS the local threads."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from kmergraph.operators import graph_build, labels, measures, merge  # noqa: E402
from kmergraph.operators.superstep import SuperstepLog  # noqa: E402
from kmergraph.plans.assemble import assemble  # noqa: E402
from kmergraph.sources import derived  # noqa: E402
from kmergraph.storage import materialize  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
K, THETA, TIP, EDIT = 21, 1, 42, 3


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    facts: dict[str, float] = {}

    def timed(name, fn):
        began = time.monotonic()
        out = fn()
        seconds[name] = round(time.monotonic() - began, 3)
        return out

    reads = materialize(derived.shred_reads(spark, SF_DIR))
    facts["reads"] = reads.count()
    materialize(graph_build.build(reads.limit(2000), K, THETA)).count()  # warm-up
    edges = timed("construction_count", lambda: materialize(graph_build.filter_low(graph_build.count_kp1(reads, K), THETA)))
    # the slower baselines on request: they take minutes at sf0.1
    for counting in ("combine", "none", "minimizer") if os.environ.get("BENCH_BASELINES") else ():
        timed(f"construction_count_{counting}", lambda c=counting: materialize(graph_build.filter_low(graph_build.count_kp1(reads, K, counting=c), THETA)))
    half = timed("construction_vertices", lambda: materialize(graph_build.half_edges(edges, K)))
    log = SuperstepLog("label")
    found = timed("labelling", lambda: materialize(labels.label(half, log=log)))
    facts |= {"labelling_rounds": log.supersteps, "vertices": found.count()}
    contigs = timed("merging", lambda: materialize(merge.contigs(half, K, labels=found, tip_len=TIP)))
    timed("merging_pandas_walk", lambda: materialize(merge.contigs(half, K, labels=found, tip_len=TIP, method="walk")))
    facts["n50_round_1"] = measures.nx(contigs).first()[0]
    for rounds in (1, 2):
        g = timed(f"assemble_{rounds}", lambda r=rounds: assemble(reads, K, THETA, TIP, EDIT, r))
        facts[f"n50_assemble_{rounds}"] = measures.nx(g.contigs.withColumn("len", F.col("len").cast("long"))).first()[0]
    total = sum(v for k, v in seconds.items() if k in ("construction_count", "construction_vertices", "labelling", "merging"))
    print(json.dumps({"metric": "graph construction to contigs", "value": round(total, 3), "unit": "sec", "queries": seconds, "facts": facts, "sf": SF_DIR.rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
