"""Line dedup by pairwise alignment.

A line is a stretch of text up to a line end or a sentence end, so a passage pasted into a longer line is found
too. Blocks of consecutive lines with ``MIN_BLOCK_WORDS`` words or more that any earlier document has too are deleted from
the later document. Documents are ordered by id.

Lines are compared as the shortest windows of lines with so many words, since single lines can be too short to tell
anything; a block is the union of the windows in it. A shared window pairs a document with the first one that has it, so
there are at most as many pairs as shared windows, whatever the number of copies. A document is aligned with its partners by
patience diff, those with the rarest shared windows first, so frequent lines lead to an alignment only where no rarer ones
explain them. A partner's side of an alignment is its shared windows in the order they have there: it never exceeds the
later document, and a long document with many followers is not copied to each. What an alignment in order cannot match
(passages moved or repeated) is found by an exact check after the last one. Every line that goes still stands in an
earlier document: the first document of its window has it, or lost it to one before.

Defined results: null and empty texts have no lines; rows of one id are one document and never compared with each other, but
each loses its own lines; a null id comes before all others; other columns are kept as they are; an empty table gives no rows.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kmergraph.llm.common import WORD, load, trim
from kmergraph.storage import materialize, release

MIN_BLOCK_WORDS = 8
#: Stands for a null id, before all others.
NULL_ID = -(1 << 63)
#: A letter of a script without spaces counts as a word, a line of such a script being one word otherwise.
_SPACELESS = re.compile("[\u0e00-\u0eff\u1000-\u109f\u1780-\u17ff\u3040-\u30ff\u3400-\u9fff\U00020000-\U0003ffff]")
_LINE = re.compile(r"[^\n]*?(?:[.!?](?=[ \t])[ \t]+|\n|\Z)")


def lines_of(text: str | None) -> list[str]:
    """The text cut after line ends and after sentence ends; the pieces join to the text."""
    return [piece for piece in _LINE.findall(text) if piece] if text else []


def parsed(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, pos, hash, words) of every line with a word, in order: the hash is of its words."""
    text_no, pos, code, size = [], [], [], []
    for k, text in enumerate(texts):
        spaceless = text and not text.isascii() and _SPACELESS.search(text)
        for i, line in enumerate(lines_of(text)):
            words = line.encode("utf-8", "surrogatepass").split()
            if words:
                text_no.append(k)
                pos.append(i)
                code.append(xxhash.xxh3_64_intdigest(b" ".join(words)))
                size.append(max(len(words), len(_SPACELESS.findall(line))) if spaceless else len(words))
    return np.array(text_no, np.int64), np.array(pos, np.int64), np.array(code, np.uint64), np.array(size, np.int64)


def windows(runs: np.ndarray, codes: np.ndarray, sizes: np.ndarray, min_words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, hash) of the shortest windows of lines with ``min_words`` words, from each line on and up to each line.

    A window lies within one run of lines (``runs`` numbers them: the texts), pieces without a word not counting. Every block of enough words is the union of the
    windows in it, so two texts share a block exactly where they share windows.
    """
    n = len(codes)
    total = np.concatenate([[0], np.cumsum(sizes)])
    at = np.arange(n)
    end = np.searchsorted(total, total[:-1] + min_words)
    on = end <= np.searchsorted(runs, runs, "right")
    start = np.searchsorted(total, total[1:] - min_words, "right") - 1
    up = start >= np.searchsorted(runs, runs, "left")
    spans = np.unique(np.concatenate([at[on] * (n + 1) + end[on], start[up] * (n + 1) + at[up] + 1]))
    start, end = spans // (n + 1), spans % (n + 1)
    found = codes[start] if n else codes
    length, k = end - start, 1
    while (more := np.flatnonzero(length > k)).size:
        found[more] = _mix(found[more] * np.uint64(0x9E3779B97F4A7C15) + codes[start[more] + k])
        k += 1
    return start, end, found.view(np.int64)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def window_rows(docs: DataFrame, min_words: int = MIN_BLOCK_WORDS) -> DataFrame:
    """(doc, hash, at): the distinct windows of every row, and the line each starts at first."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            text_no, _, codes, sizes = parsed(pdf["text"].tolist())
            start, _, found = windows(text_no, codes, sizes, min_words)
            own = text_no[start]
            at = (start - np.searchsorted(text_no, own)).astype(np.int32)
            yield pd.DataFrame({"doc": pdf["doc"].to_numpy()[own], "hash": found, "at": at}).drop_duplicates(["doc", "hash"])
            del pdf, text_no, codes, sizes, start, found, own, at
            trim()

    slim = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc"), "text")
    return slim.mapInPandas(run, "doc long, hash long, at int")


def cut_of(text: str | None, known: np.ndarray, holders: np.ndarray, places: np.ndarray, min_words: int) -> tuple[list[int], int]:
    """Positions of the text's lines that go, and how many of them no alignment matched in order.

    ``known`` are the windows that earlier documents have, ``holders`` the first of these, ``places`` the number of
    documents (upper half) and the line in the holder (lower half).
    """
    _, pos, codes, sizes = parsed([text])
    start, end, found = windows(np.zeros(len(pos), np.int64), codes, sizes, min_words)
    order = np.argsort(known)
    where = order[np.minimum(np.searchsorted(known, found, sorter=order), len(known) - 1)]
    hit = np.flatnonzero(known[where] == found)
    where = where[hit]
    rows = list(zip(start[hit].tolist(), end[hit].tolist(), found[hit].tolist(), places[where].tolist(), strict=True))
    partners: dict[int, list[int]] = {}
    for i, holder in enumerate(holders[where].tolist()):
        partners.setdefault(holder, []).append(i)
    gone = bytearray(len(pos))
    for _, own in sorted(partners.items(), key=lambda p: (min(rows[i][3] >> 32 for i in p[1]), -len(p[1]), p[0])):
        # windows whose lines have all gone are explained by an alignment before
        own = [i for i in own if gone.find(0, rows[i][0], rows[i][1]) >= 0]
        theirs = sorted({(rows[i][3] & 0xFFFFFFFF, rows[i][1] - rows[i][0], rows[i][2]) for i in own})
        for _, j in patience([x[2] for x in theirs], [rows[i][2] for i in own]):
            _remove(gone, *rows[own[j]][:2])
    aligned = sum(gone)
    for s, e, _, _ in rows:
        _remove(gone, s, e)
    return pos[np.frombuffer(gone, np.uint8) > 0].tolist(), sum(gone) - aligned


def _remove(gone: bytearray, start: int, end: int) -> None:
    gone[start:end] = b"\1" * (end - start)


def patience(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Matched index pairs of two sequences by patience diff; gaps without unique lines by their longest common subsequence."""
    matched: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            matched.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            matched.append((a1, b1))
        if a0 >= a1 or b0 >= b1:
            continue
        in_a, in_b = Counter(a[a0:a1]), Counter(b[b0:b1])
        at = {x: i for i, x in enumerate(a[a0:a1], a0) if in_a[x] == 1 and in_b.get(x) == 1}
        anchors = _increasing([(at[x], i) for i, x in enumerate(b[b0:b1], b0) if x in at])
        if anchors:
            edges = [(a0 - 1, b0 - 1), *anchors, (a1, b1)]
            matched += anchors
            for (pa, pb), (na, nb) in zip(edges, edges[1:], strict=False):
                todo.append((pa + 1, na, pb + 1, nb))
        elif common := in_a.keys() & in_b.keys():
            # no unique line: a longest common subsequence, as the longest increasing run of all equal pairs, those of
            # one line of b from the last place in a on, so that a line is matched once at most
            places: dict[int, list[int]] = {x: [] for x in common}
            for i in range(a1 - 1, a0 - 1, -1):
                if a[i] in places:
                    places[a[i]].append(i)
            matched += _increasing([(i, j) for j in range(b0, b1) for i in places.get(b[j], ())])
    return sorted(matched)


def _increasing(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Longest subsequence of pairs, in order of the second, whose first entries increase."""
    tops: list[int] = []
    ends: list[int] = []
    back: list[int] = []
    for i, (x, _) in enumerate(pairs):
        k = bisect_left(tops, x)
        back.append(ends[k - 1] if k else -1)
        if k == len(tops):
            tops.append(x)
            ends.append(i)
        else:
            tops[k], ends[k] = x, i
    out = []
    i = ends[-1] if ends else -1
    while i >= 0:
        out.append(pairs[i])
        i = back[i]
    return out[::-1]


def common_blocks(a: list[tuple[int, int, int]], b: list[tuple[int, int, int]], min_words: int = MIN_BLOCK_WORDS) -> list[int]:
    """Positions in ``b`` of aligned blocks with enough words; a line is (position, hash, words).

    Lines are adjacent in a block when no other line with a word is between them, whatever their positions.
    """
    found: list[int] = []
    block: list[tuple[int, int]] = []
    for i, j in [*patience([x[1] for x in a], [x[1] for x in b]), (-1, -1)]:
        if block and (i, j) != (block[-1][0] + 1, block[-1][1] + 1):
            if sum(b[y][2] for _, y in block) >= min_words:
                found += [b[y][0] for _, y in block]
            block = []
        block.append((i, j))
    return found


def known_windows(docs: DataFrame, min_words: int = MIN_BLOCK_WORDS) -> DataFrame:
    """(doc, known, holders, places): the windows of each document that an earlier one has, as ``cut_of`` takes them."""
    rows = materialize(window_rows(docs, min_words))
    # what one document repeats inside itself leads nowhere: a window counts once it has two documents
    ends = rows.groupBy("hash").agg(F.min("doc").alias("first"), F.min_by("at", "doc").alias("at"), F.count(F.lit(1)).alias("n"))
    # written, so that the join below reads both sides from plain exchanges and frequent windows are split over tasks
    place = (F.shiftleft(F.least("n", F.lit((1 << 31) - 1)), 32) + F.col("at")).alias("place")
    met = materialize(ends.filter("n > 1").select("hash", "first", place))
    slim = rows.select("doc", "hash")
    shared = materialize(slim.join(met, "hash").filter(F.col("first") < F.col("doc")).select("doc", "hash", "first", "place"))
    release(rows)
    release(met)
    lists = {"known": "hash", "holders": "first", "places": "place"}
    return shared.groupBy("doc").agg(*(F.collect_list(c).alias(name) for name, c in lists.items()))


def _free(name: str, columns: list[str]) -> str:
    """``name``, with underscores added while a column has it."""
    taken = {c.lower() for c in columns}
    while name in taken:
        name += "_"
    return name


def dedup(docs: DataFrame, min_words: int = MIN_BLOCK_WORDS) -> DataFrame:
    """``docs`` with the duplicate lines cut out of their texts (an integer ``n_chars`` follows), ``cut``: their positions,
    and ``n_moved``: how many of them no alignment matched in order. New names get underscores where ``docs`` has them."""
    names = {x: _free(x, docs.columns) for x in ("doc", "known", "holders", "places", "cut", "n_moved")}
    found = known_windows(docs, min_words)
    found = found.select(*(F.col(c).alias(names[c]) for c in found.columns))
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID))
    joined = docs.join(found, key == F.col(names["doc"]), "left").drop(names["doc"])
    added = [T.StructField(names["cut"], T.ArrayType(T.IntegerType())), T.StructField(names["n_moved"], T.LongType())]
    columns, known_at = docs.columns, [names[x] for x in ("known", "holders", "places")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, cuts, moved = batch.column("text").to_pylist(), [], []
            lists = [batch.column(c) for c in known_at]
            for k, text in enumerate(texts):
                cut, late = [], 0
                if text and lists[0][k].is_valid:
                    cut, late = cut_of(text, *(x[k].values.to_numpy() for x in lists), min_words)
                if cut:
                    gone = set(cut)
                    texts[k] = "".join(line for i, line in enumerate(lines_of(text)) if i not in gone)
                cuts.append(cut or None)
                moved.append(late)
            own = {c: batch.column(c) for c in columns}
            own["text"] = pa.array(texts, own["text"].type)
            if "n_chars" in own and pa.types.is_integer(own["n_chars"].type):
                own["n_chars"] = pa.array([len(t or "") for t in texts], own["n_chars"].type)
            yield pa.RecordBatch.from_arrays([*own.values(), pa.array(cuts, pa.list_(pa.int32())), pa.array(moved, pa.int64())], [*columns, *(f.name for f in added)])
            del batch, texts, cuts, moved, lists, own
            trim()

    return joined.mapInArrow(run, T.StructType([*docs.schema.fields, *added]))


def without_emptied(docs: DataFrame, min_words: int = MIN_BLOCK_WORDS) -> DataFrame:
    """``dedup`` in the columns of ``docs``, without the documents that had words and lost all of them."""
    kept = dedup(docs, min_words)
    return kept.filter(F.col(_free("cut", docs.columns)).isNull() | F.col("text").rlike(WORD)).select(*docs.columns)


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the alignments delete from each of ``documents``, and the text that stays.

    (doc_id, n_cut, cut_lines, n_moved, kept_chars, kept_sha256); cut_lines are positions among the text's lines, n_moved
    counts those that only the check after the alignments finds.
    """
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    kept = dedup(docs)
    text = F.coalesce("text", F.lit(""))
    cut = F.coalesce("cut", F.array().cast("array<int>"))
    return kept.select(
        "doc_id",
        F.size(cut).cast("long").alias("n_cut"),
        cut.alias("cut_lines"),
        "n_moved",
        F.length(text).cast("long").alias("kept_chars"),
        F.sha2(text, 256).alias("kept_sha256"),
    )
