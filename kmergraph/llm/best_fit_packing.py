"""Hierarchical residual packing of token sequences.

1. Documents are tokenised; only those longer than a sequence are cut, into full pieces after a shorter first.
2. Pieces are dealt by hash into groups of about ``GROUP_ITEMS`` and packed best-fit decreasing per group.
3. Nearly full bins are final. All others go up a tree as items: ``FAN_IN`` groups become one node, where they are packed
   best-fit again. A node takes about ``GROUP_ITEMS`` bins; where more stay underfull there are more nodes, dealt anew each
   round, and rounds end at one node or when a round of as many nodes merges nothing.

Defined results: null and empty texts are one token (the end id); repeated rows and ids are packed as separate
documents; ties are ordered by document and piece; other columns of documents are ignored, and of items kept, unless
they have a name that the packing needs, which is an error; an empty table gives no rows.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kmergraph.llm import tokens
from kmergraph.llm.common import load
from kmergraph.storage import materialize

CAPACITY = 2048
END_ID = 0
GROUP_ITEMS = 8192
FAN_IN = 8
NEARLY_FULL = 0.98


def pieces(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): the documents' token ids, ended and cut."""
    path = path or tokens.default_path()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids_of = tokens.encoder(path).ids
        end = np.array([END_ID], dtype="<u4").tobytes()
        for pdf in batches:
            rows = []
            for doc_id, text in zip(pdf["doc_id"].array, pdf["text"], strict=True):
                ids = ids_of(text) + end
                total = len(ids) // 4
                start, piece = 0, 0
                while start < total:
                    length = capacity if start or total <= capacity else (total % capacity or capacity)
                    length = min(length, total - start)
                    rows.append((doc_id, piece, start, length, zlib.crc32(ids[4 * start : 4 * (start + length)])))
                    start += length
                    piece += 1
            yield pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"])

    slim = docs.select("doc_id", "text")
    kind = slim.schema["doc_id"].dataType.simpleString()
    return slim.mapInPandas(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long")


def best_fit(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bin and offset of each item, packed in the given order into the fullest bin that takes it; bins' fills.

    Bins are stacked by residual; a bit set of the residuals in use finds the best in constant time.
    """
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    used, fills = 0, []
    bins, offsets = np.empty(len(sizes), np.int64), np.empty(len(sizes), np.int64)
    for i, size in enumerate(sizes.tolist()):
        fitting = used >> size
        if fitting:
            residual = size + (fitting & -fitting).bit_length() - 1
            stack = stacks[residual]
            b = stack.pop()
            if not stack:
                used ^= 1 << residual
        else:
            residual, b = capacity, len(fills)
            fills.append(0)
        bins[i], offsets[i] = b, fills[b]
        fills[b] += size
        residual -= size
        stacks[residual].append(b)
        used |= 1 << residual
    return bins, offsets, np.array(fills, np.int64)


def pack(items: DataFrame, capacity: int = CAPACITY, group_items: int = GROUP_ITEMS) -> DataFrame:
    """``items`` (any columns with ``doc_id``, ``piece``, ``length``) with ``sequence_id`` and ``offset``."""
    items = materialize(items)
    n_groups = max(1, -(-items.count() // group_items))
    clash = [c for c in items.columns if c in ("group", "sequence_id", "offset") or re.fullmatch(r"(bin|offset|fill|open)0", c)]
    if clash:
        raise ValueError(f"columns named {clash} clash with those of the packing: rename them")
    dealt = items.withColumn("group", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(n_groups)))
    out_schema = T.StructType(items.schema.fields[:])
    for name, kind in (("bin0", "long"), ("offset0", "long"), ("fill0", "long"), ("open0", "boolean")):
        out_schema.add(name, kind)

    def pack_group(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "doc_id", "piece"], ascending=[False, True, True], kind="stable")
        packed = _packed(pdf, pdf["length"].to_numpy(), capacity, 0, int(pdf["group"].iloc[0]))
        return packed.drop(columns="group")[out_schema.names]

    placed = materialize(dealt.groupBy("group").applyInPandas(pack_group, out_schema))
    bins = placed.filter("open0").groupBy("bin0").agg(F.first("fill0").alias("fill0"))
    level, nodes, open_bins, maps = 0, n_groups, bins.count(), []
    while nodes > 1 and open_bins > 1:
        wanted = max(-(-nodes // FAN_IN), -(-open_bins // group_items))
        level += 1
        moved = materialize(_merge(bins, level, wanted, capacity))
        maps.append(moved)
        made = moved.agg(F.count_distinct(f"bin{level}")).first()[0]
        if made == open_bins and wanted >= nodes:
            break
        bins = moved.filter(f"open{level}").groupBy(f"bin{level}").agg(F.first(f"fill{level}").alias(f"fill{level}"))
        nodes, open_bins = wanted, bins.count()
    if not maps:
        return placed.select(*items.columns, F.col("bin0").alias("sequence_id"), F.col("offset0").cast("long").alias("offset"))
    # the tree is composed from its root down, so the pieces are joined once
    last = [f"bin{level}", f"offset{level}"]
    moves = maps[-1].select(f"bin{level - 1}", F.col(last[0]).alias("last"), F.col(last[1]).alias("shift"))
    for below in range(level - 1, 0, -1):
        step = maps[below - 1].join(moves, f"bin{below}", "left")
        moves = step.select(
            f"bin{below - 1}", F.coalesce("last", f"bin{below}").alias("last"),
            (F.col(f"offset{below}") + F.coalesce("shift", F.lit(0))).alias("shift"),
        )
    whole = placed.select(F.struct(*items.columns).alias("item"), "bin0", "offset0").join(materialize(moves), "bin0", "left")
    offset = (F.col("offset0") + F.coalesce("shift", F.lit(0))).cast("long")
    return whole.select("item.*", F.coalesce("last", "bin0").alias("sequence_id"), offset.alias("offset"))


_GROUP_BITS = 28


def _packed(pdf: pd.DataFrame, sizes: np.ndarray, capacity: int, level: int, group: int) -> pd.DataFrame:
    """``pdf`` (in packing order) with bin, offset, the bin's fill and whether the bin goes on to the next level."""
    bins, offsets, fills = best_fit(sizes, capacity)
    base = (level << 56) + (group << _GROUP_BITS)
    goes_on = fills < NEARLY_FULL * capacity
    return pdf.assign(
        **{f"bin{level}": bins + base, f"offset{level}": offsets, f"fill{level}": fills[bins], f"open{level}": goes_on[bins]}
    )


def _merge(bins: DataFrame, level: int, nodes: int, capacity: int) -> DataFrame:
    """One level of the tree: open bins, packed as items of their node."""
    below = level - 1
    schema = f"bin{below} long, bin{level} long, offset{level} long, fill{level} long, open{level} boolean"
    names = [c.split()[0] for c in schema.split(", ")]

    def pack_node(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values([f"fill{below}", f"bin{below}"], ascending=[False, True], kind="stable")
        return _packed(pdf, pdf[f"fill{below}"].to_numpy(), capacity, level, int(pdf["node"].iloc[0]))[names]

    dealt = bins.withColumn("node", F.pmod(F.xxhash64(f"bin{below}", F.lit(level)), F.lit(nodes)))
    return dealt.groupBy("node").applyInPandas(pack_node, schema)


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` packed into sequences of at most 2048 tokens; one row per piece."""
    return pack(pieces(load(spark, sf_dir, "documents")))
