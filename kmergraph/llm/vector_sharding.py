"""Sharding by vector bin packing: bytes, tokens and rows are balanced jointly.

The unit of placement is a group of equal texts; it goes where the dot product of its (bytes, tokens, rows) with
the shards' residual capacities is highest. Placement is hierarchical: tasks place their groups into local cells
the same way, cells of 64 tasks are placed into cells again until 64 tasks' cells are left, and the driver places
those and the few groups that hold over 1/4096 of all bytes, largest first: both are bounded in number whatever the
input. A group beyond ``MAX_GROUP`` of a shard's
capacity is dealt by document hash into parts that are placed like groups: it could not stay in one shard with
sizes near equal.

Defined results: null text counts as the empty text; repeated rows and ids are separate rows; ties go by key;
other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kmergraph.llm.common import load, n_words
from kmergraph.storage import materialize

SHARDS = 16
LAW = "bytes"
LEAD = 16
#: Largest share of a shard's bytes that a group of equal texts may take and stay whole.
MAX_GROUP = 0.5
#: A group with more than this share of all bytes is placed by the driver: at most 4096 of them exist.
LARGE = 1 / 4096
CELLS = 64
DEALS, DEAL_GROUPS = 64, 8192


def place(vectors: np.ndarray, n_bins: int) -> np.ndarray:
    """Bin of each vector, in decreasing order of its first measure, by the highest dot product with what is left.

    Measures are scaled to a bin's capacity, so residuals may go below zero for the last vectors; the first measure
    weighs ``LEAD`` times as much as the others, for its law must hold where they pull apart.
    """
    share = vectors * (n_bins / np.maximum(vectors.sum(0), 1))
    weights = np.ones(vectors.shape[1])
    weights[0] = LEAD
    residual = np.ones((n_bins, vectors.shape[1]))
    bins = np.empty(len(vectors), np.int64)
    for i in np.argsort(-share[:, 0], kind="stable"):
        b = int(np.argmax(residual @ (weights * share[i])))
        bins[i] = b
        residual[b] -= share[i]
    return bins


def assign(docs: DataFrame, n_shards: int = SHARDS) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot): every document's shard and its place there."""
    spark = docs.sparkSession
    text = F.coalesce("text", F.lit(""))
    slim = materialize(
        docs.select(
            "doc_id",
            (F.octet_length(text) + 1).cast("long").alias("size"),
            n_words(text).alias("words"),
            F.crc32(text.cast("binary")).alias("text_crc32"),
            F.unhex(F.md5(text.cast("binary"))).alias("key"),
        )
    )
    measures = [F.sum("size").alias("size"), F.sum("words").alias("words"), F.count(F.lit(1)).alias("rows")]
    groups = materialize(slim.groupBy("key").agg(*measures))
    total, n_groups = groups.agg(F.sum("size"), F.count(F.lit(1))).first()
    part_bytes = max(1.0, MAX_GROUP * (total or 0) / n_shards)
    is_large = F.col("size") > LARGE * (total or 0)
    n_parts = F.ceil(F.col("size") / part_bytes).cast("int")

    # Large groups: bounded in number, so they are joined by broadcast and their parts' sums are collected.
    large = groups.filter(is_large).select("key", n_parts.alias("n_parts"))
    dealt = slim.join(F.broadcast(large), "key", "left")
    dealt = dealt.withColumn("part", F.pmod(F.xxhash64("doc_id"), "n_parts"))
    parts = dealt.filter("n_parts IS NOT NULL").groupBy("key", "part").agg(*measures).orderBy("key", "part").collect()

    # Small groups: placed locally into cells.
    deals = int(max(DEALS, n_groups // DEAL_GROUPS))
    small = groups.filter(~is_large).withColumn("deal", F.pmod(F.xxhash64("key"), F.lit(deals)).cast("long"))

    def place_locally(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(pdf.columns[0])
        return pdf.assign(cell=pdf["deal"] * CELLS + place(pdf[["size", "words", "rows"]].to_numpy(float), CELLS))

    vector = "size long, words long, rows long, deal long, cell long"
    celled = materialize(small.groupBy("deal").applyInPandas(place_locally, f"key binary, {vector}"))
    of_key, here = celled.select("key", "cell"), celled
    while deals > DEALS:
        sums = here.groupBy(F.col("cell").alias("below")).agg(F.sum("size").alias("size"), F.sum("words").alias("words"), F.sum("rows").alias("rows"))
        deals = -(-deals // DEALS)
        above = sums.withColumn("deal", F.floor(F.col("below") / (CELLS * DEALS)).cast("long"))
        here = materialize(above.groupBy("deal").applyInPandas(place_locally, f"below long, {vector}"))
        of_key = of_key.withColumnRenamed("cell", "below").join(here.select("below", "cell"), "below").select("key", "cell")
    cells = here.groupBy("cell").agg(F.sum("size"), F.sum("words"), F.sum("rows")).orderBy("cell").collect()

    vectors = np.array([[*r[2:]] for r in parts] + [[*r[1:]] for r in cells], float).reshape(-1, 3)
    shards = place(vectors, n_shards).tolist()
    of_part = spark.createDataFrame(
        [(r["key"], r["part"], s) for r, s in zip(parts, shards)], "key binary, part long, part_shard int"
    )
    of_cell = spark.createDataFrame([(r["cell"], s) for r, s in zip(cells, shards[len(parts) :])], "cell long, cell_shard int")
    by_key = of_key.join(F.broadcast(of_cell), "cell").select("key", "cell_shard")
    whole = dealt.filter("n_parts IS NULL").join(by_key, "key").withColumnRenamed("cell_shard", "shard")
    split = dealt.filter("n_parts IS NOT NULL").join(F.broadcast(of_part), ["key", "part"]).withColumnRenamed("part_shard", "shard")
    columns = ["doc_id", "size", "text_crc32", "shard"]
    return _slots(materialize(whole.select(columns).unionByName(split.select(columns))), n_shards)


def _slots(rows: DataFrame, n_shards: int) -> DataFrame:
    """Gapless places in each shard: exact inside hash ranges of ids, offset by the counts of the ranges before."""
    ranges = int(min(max(16, rows.count() // (n_shards * 65536)), 4096))
    ranged = rows.withColumn("range", F.pmod(F.xxhash64("doc_id"), F.lit(ranges)).cast("int"))
    before = Window.partitionBy("shard").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    starts = ranged.groupBy("shard", "range").agg(F.count(F.lit(1)).alias("n"))
    starts = starts.select("shard", "range", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    nth = F.row_number().over(Window.partitionBy("shard", "range").orderBy("doc_id", "size", "text_crc32")) - 1
    slotted = ranged.withColumn("nth", nth).join(F.broadcast(starts), ["shard", "range"])
    return slotted.select(*rows.columns, (F.col("start") + F.col("nth")).cast("long").alias("slot"))


def op2_vector_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` in 16 shards of nearly equal bytes."""
    placed = assign(load(spark, sf_dir, "documents"))
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit(LAW).alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )
