"""Lempel-Ziv phrase fingerprints.

A text's UTF-8 bytes are parsed into dictionary phrases (each the shortest run not seen as a phrase before), every phrase is
hashed, and the ``K`` smallest hashes of the phrase set are its fingerprint. The likeness of two fingerprints is the
share of common hashes among the ``K`` smallest of both together: an estimate of how alike the texts' dictionaries
are, hence of how well one text compresses the other.

Defined results: null is the empty text, whose fingerprint is empty; two empty fingerprints have likeness 1, one
empty one likeness 0; repeated rows give equal fingerprints; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kmergraph.llm.common import load, shuffle_width

K = 128


class Parser:
    """Incremental phrase parser; a copy taken at any byte parses several continuations of one text.

    The dictionary is a trie in one dict, from (node, byte) to a node's number; nodes are numbered as they come.
    """

    __slots__ = ("node", "trie")

    def __init__(self, trie: dict[int, int] | None = None, node: int = 0):
        self.trie, self.node = {} if trie is None else trie, node

    def copy(self) -> Parser:
        return Parser(self.trie.copy(), self.node)

    def feed(self, data: bytes) -> None:
        trie, node = self.trie, self.node
        get, n = trie.get, len(self.trie)
        for byte in data:
            code = node << 8 | byte
            node = get(code)
            if node is None:
                n += 1
                trie[code] = n
                node = 0
        self.node = node

    def signature(self, k: int = K) -> np.ndarray:
        """The ``k`` smallest 32-bit hashes of the phrases, ascending; an unfinished last phrase is one already known."""
        if not self.trie:
            return np.empty(0, np.uint32)
        codes = np.fromiter(self.trie, np.int64, len(self.trie))
        parents, letters = codes >> 8, (codes & 255).astype(np.uint64)
        # A phrase's hash extends its parent's; generations of the trie are hashed one after the other.
        hashes = np.zeros(len(codes) + 1, np.uint64)
        hashes[0] = np.uint64(0x9E3779B97F4A7C15)
        done = np.zeros(len(codes) + 1, bool)
        done[0] = True
        rest = np.arange(len(codes))
        while len(rest):
            ready = done[parents[rest]]
            now = rest[ready]
            hashes[now + 1] = _mix(hashes[parents[now]] * np.uint64(257) + letters[now] + np.uint64(1))
            rest = rest[~ready]
            done[now + 1] = True
        short = (_mix(hashes[1:]) >> np.uint64(32)).astype(np.uint32)
        if len(short) > 2 * k:
            short = np.partition(short, 2 * k)[: 2 * k]
        return np.unique(short)[:k]


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (public constants of a well-known mixer)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def likeness(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated Jaccard similarity of two phrase sets from their smallest hashes."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    merged = np.concatenate([a, b])
    merged.sort()
    again = np.flatnonzero(merged[1:] == merged[:-1])  # hashes of both, at their first place
    distinct = len(merged) - len(again)
    if distinct <= k:
        return len(again) / distinct
    # the i-th common hash has i common ones before it, so so many fewer distinct ones
    return int(np.count_nonzero(again - np.arange(len(again)) < k)) / k


def signature(text: str | None) -> np.ndarray:
    parser = Parser()
    parser.feed((text or "").encode("utf-8", "surrogatepass"))
    return parser.signature()


def to_string(signature: np.ndarray) -> str:
    return signature.astype(">u4").tobytes().hex()


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint) of every document."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "fingerprint": [to_string(signature(t)) for t in pdf["text"]]})

    slim = docs.select("doc_id", "text")
    return slim.mapInPandas(run, f"doc_id {slim.schema['doc_id'].dataType.simpleString()}, fingerprint string")


_COLUMNS = {
    "doc_id": "long", "n_chars": "long", "edited_sha256": "string", "fingerprint": "string",
    "edited_fingerprint": "string", "near_edited": "double", "near_next": "double",
}


def compare_neighbours(docs: DataFrame) -> DataFrame:
    """Each document against its half-replaced text and against the next document in descending id order.

    Rows are range-dealt by id; the first row of a range is also sent, as a guest, to the range before it in that
    order, so every task knows the next document of its last row. The last document's next is the first of all.
    Null ids come last; equal ids are ordered by text.
    """
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    ids = slim.select("doc_id")
    n = max(2, shuffle_width(docs.sparkSession))
    cuts = ids.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 10_000)).first()[0] or []
    cuts = sorted(set(cuts))
    # number of the range: how many cuts the id reaches, by binary search in a constant array; nulls are below all
    reached = F.coalesce(F.size(F.filter(F.array(*map(F.lit, cuts)), lambda c: c <= F.col("doc_id"))), F.lit(0)) if cuts else F.lit(0)
    ranged = slim.withColumn("range", F.when(F.col("doc_id").isNull(), F.lit(-1)).otherwise(reached).cast("int"))
    # Descending order: the range before r (higher ids) needs r's first row, its highest.
    heads = {r["range"]: r["top"] for r in ranged.groupBy("range").agg(F.max("doc_id").alias("top")).collect()}
    order = sorted(heads, reverse=True)
    guest_of = {r: order[i - 1] for i, r in enumerate(order)}  # the first range is the guest of the last
    if not order:
        return docs.sparkSession.createDataFrame([], ", ".join(f"{c} {k}" for c, k in _COLUMNS.items()))
    to = F.create_map(*[F.lit(x) for r, g in guest_of.items() for x in (r, g)])
    top = F.create_map(*[F.lit(x) for r, t in heads.items() for x in (r, t)])
    is_head = F.col("doc_id").eqNullSafe(F.element_at(top, F.col("range")))
    homes = F.array(F.struct(F.col("range").alias("home"), F.lit(False).alias("guest")))
    visits = F.array(F.struct(F.element_at(to, F.col("range")).alias("home"), F.lit(True).alias("guest")))
    sent = ranged.select("doc_id", "text", F.explode(F.when(is_head, F.concat(homes, visits)).otherwise(homes)).alias("h"))
    dealt = sent.select("h.home", "h.guest", "doc_id", "text").repartition(n, "home")
    sorted_rows = dealt.sortWithinPartitions("home", "guest", F.col("doc_id").desc_nulls_last(), "text")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows: list[tuple] = []
        last = None  # (home, guest, id, text, parser's state after the text, signature)
        for pdf in batches:
            for home, guest, doc_id, text in zip(pdf["home"], pdf["guest"], pdf["doc_id"].array, pdf["text"], strict=True):
                if last and last[0] == home and last[1] and guest:
                    continue  # only the first guest of a range is the next document
                now = (home, guest, doc_id, text, *_parse(text))
                if last and last[0] == home and not last[1]:
                    rows.append(_compare(last, now))
                last = now
            if len(rows) > 500:
                yield pd.DataFrame(rows, columns=list(_COLUMNS)).astype({"doc_id": "Int64"})
                rows = []
        yield pd.DataFrame(rows, columns=list(_COLUMNS)).astype({"doc_id": "Int64"})

    return sorted_rows.mapInPandas(run, ", ".join(f"{c} {k}" for c, k in _COLUMNS.items()))


def _parse(text: str) -> tuple[Parser, np.ndarray]:
    """The parser where the edit of the text begins, and the whole text's signature."""
    kept = len(text) - len(text) // 2
    parser = Parser()
    parser.feed(text[:kept].encode("utf-8", "surrogatepass"))
    whole = parser.copy()
    whole.feed(text[kept:].encode("utf-8", "surrogatepass"))
    return parser, whole.signature()


def _compare(doc: tuple, following: tuple) -> tuple:
    _, _, doc_id, text, parser, own = doc
    cut = len(text) // 2
    added = following[3][:cut]
    parser.feed(added.encode("utf-8", "surrogatepass"))
    edited = parser.signature()
    edited_text = text[: len(text) - cut] + added
    sha = hashlib.sha256(edited_text.encode("utf-8", "surrogatepass")).hexdigest()
    return (
        doc_id, len(text), sha, to_string(own), to_string(edited), likeness(own, edited), likeness(own, following[5])
    )


def op1_lz_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of all ``documents``, of their edited texts, and their likeness to those and to the next document."""
    return compare_neighbours(load(spark, sf_dir, "documents"))
