"""Language-model scoring by context-tree weighting over bytes.

A byte is eight binary decisions; each decision (a prefix of the byte's bits) has a context tree over the bytes
before it, and mixes Krichevsky-Trofimov estimates of all depths from 0 to ``DEPTH``: a node's weighted probability is
half its own block estimate and half the product of its children's. Training counts are gathered from all training
documents; a trained node predicts by the posterior weight of its own estimate against its child's. A context that
training never met ends the path, so the deepest node met speaks.

The model never leaves the cluster: (context, byte) counts are rows. Subtrees below ``TOP`` bytes of context are worked
out where their rows are; what lies above has a size bounded by the alphabet alone (65,536 contexts of 255 decisions)
and goes through the driver. Each block of documents gets just the log-probabilities and word counts it uses.
Words are told apart by 64-bit codes.

Defined results: texts are lower-cased (A-Z) words joined by single spaces with an end mark; a null or empty text
has no word and is scored for its end mark alone; repeated rows are repeated documents, for training too; a null id
has the checksum of the empty text; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kmergraph.llm import hashing
from kmergraph.llm.common import load, shuffle_width, trim
from kmergraph.storage import materialize, sweep_shuffles

DEPTH = 5
TOP = 2
FOLDS, HELD_OUT = 7, 2
#: Marks the end of a text and what is before its start: a byte that UTF-8 never has.
MARK = b"\xff"
#: Bytes of text per block: a block's documents and the part of the model that they use are in one task.
BLOCK_BYTES = 32 << 20
#: Bytes of text worked on at once inside a block.
STEP_BYTES = 2 << 20
#: Rows that a task works on at once; it goes on to the end of a three-byte context, at most 2**24 rows further.
BATCH = 200_000


def normalise(text: bytes) -> bytes:
    """Lower-cased words, joined by single spaces."""
    return b" ".join(text.translate(hashing.LOWER).split())


def gram_codes(texts: list[bytes], depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
    """Code of (context, byte) at every byte of the texts and end marks; the texts' first positions.

    In a code the nearest context byte comes first, the byte itself last: subtrees are contiguous in code order.
    """
    data = np.frombuffer(b"".join([MARK * depth + t + MARK for t in texts]), np.uint8)
    sizes = np.fromiter(map(len, texts), np.int64, len(texts)) + 1
    # positions of the scored bytes: each text's run after its padding
    starts = np.cumsum(sizes) - sizes
    at = np.arange(int(sizes.sum())) + np.repeat(depth * np.arange(1, len(texts) + 1), sizes)
    codes = np.zeros(len(at), np.int64)
    for d in range(1, depth + 1):
        codes |= data[at - d]
        codes <<= 8
    codes |= data[at]
    return codes, starts


def _log_block(n0: np.ndarray, n1: np.ndarray) -> np.ndarray:
    """Log of the Krichevsky-Trofimov probability of a block with these counts."""
    return _lgamma(n0 + 0.5) + _lgamma(n1 + 0.5) - 2 * _LG_HALF - _lgamma(n0 + n1 + 1.0)


_LG_HALF = 0.5723649429247001


def _lgamma(x: np.ndarray) -> np.ndarray:
    """Log-gamma for positive arguments: shift by eight, then the asymptotic series."""
    x = np.asarray(x, np.float64)
    product = np.ones_like(x)
    for i in range(8):
        product *= x + i
    y = x + 8
    inv = 1 / (y * y)
    series = (1 / 12 - inv * (1 / 360 - inv * (1 / 1260 - inv / 1680))) / y
    return (y - 0.5) * np.log(y) - y + 0.9189385332046727 + series - np.log(product)


def _half_sum(own: np.ndarray, children: np.ndarray) -> np.ndarray:
    return np.logaddexp(own, children) - np.log(2.0)


def _group(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order, and each key's place among them."""
    codes, distinct = pd.factorize(keys, sort=True)
    return distinct, codes


class Level:
    """Nodes of one depth and one decision: counts, weighted probability, and the share of the own estimate."""

    def __init__(self, keys, n0, n1, children, n_children_log):
        self.keys, self.n0, self.n1 = keys, n0, n1
        own = _log_block(n0, n1)
        self.weighted = own if children is None else _half_sum(own, n_children_log)
        # posterior share of the own estimate against the children's
        self.share = np.ones(len(keys)) if children is None else 1 / (1 + np.exp(np.clip(n_children_log - own, -700, 700)))
        self.estimate = (n1 + 0.5) / (n0 + n1 + 1.0)


def subtree(codes: np.ndarray, counts: np.ndarray, depth: int = DEPTH, top: int = TOP):
    """Work out all trees below ``top`` context bytes for sorted (context, byte) codes.

    Returns, per decision, the probability that each code's bit is 1 as seen by depths top+1 .. depth (NaN where no
    node was met), and the rows (context of ``top`` bytes, decision, n0, n1, children's log probability).
    """
    symbols = codes & 255
    seen = np.empty((8, len(codes)))
    rows = []
    for j in range(8):
        bit = (symbols >> (7 - j)) & 1
        decision = (1 << j) | (symbols >> (8 - j))
        levels, places = [], []
        keys = (codes >> 8 << 8) | decision
        distinct, place = _group(keys)
        n1 = np.bincount(place, counts * bit, len(distinct))
        n0 = np.bincount(place, counts, len(distinct)) - n1
        levels.append(Level(distinct, n0, n1, None, None))
        places.append(place)
        for d in range(depth - 1, top - 1, -1):
            below = levels[-1]
            shorter = (below.keys >> (8 * (depth - d + 1)) << (8 * (depth - d + 1))) | (below.keys & 255)
            distinct, up = _group(shorter)
            n0 = np.bincount(up, below.n0, len(distinct))
            n1 = np.bincount(up, below.n1, len(distinct))
            children = np.bincount(up, below.weighted, len(distinct))
            if d == top:
                context = distinct >> (8 * (depth - top + 1))
                rows.append((context, distinct & 255, n0, n1, children))
            else:
                levels.append(Level(distinct, n0, n1, True, children))
                places.append(up[places[-1]])
        p = np.full(len(codes), np.nan)
        for level, place in zip(levels, places, strict=True):  # deepest first
            known = (level.n0 + level.n1) > 0
            mixed = level.share[place] * level.estimate[place] + (1 - level.share[place]) * p
            p = np.where(known[place], np.where(np.isnan(p), level.estimate[place], mixed), np.nan)
        seen[j] = p
    return seen, [np.concatenate(x) for x in zip(*rows, strict=True)]


class Upper:
    """Depths 0 .. ``TOP``: for every context of two bytes and decision, p(1) = a + b * p(1 below), or alone."""

    def __init__(self, context: np.ndarray, decision: np.ndarray, n0: np.ndarray, n1: np.ndarray, children: np.ndarray):
        keys = context.astype(np.int64) << 8 | decision
        self.keys, place = _group(keys)
        n0, n1, children = (np.bincount(place, x, len(self.keys)) for x in (n0, n1, children))
        levels, ups = [Level(self.keys, n0, n1, True, children)], []
        for d in range(TOP - 1, -1, -1):
            below = levels[-1]
            cut = 8 * (TOP - d + 1)
            distinct, up = _group((below.keys >> cut << cut) | (below.keys & 255))
            levels.append(
                Level(distinct, *(np.bincount(up, x, len(distinct)) for x in (below.n0, below.n1)), True, np.bincount(up, below.weighted, len(distinct)))
            )
            ups.append(up)
        # from the root down: p = fixed + open * (what deeper nodes say); alone: nothing deeper was met
        root = levels[-1]
        fixed, left, alone = root.share * root.estimate, 1 - root.share, root.estimate
        for level, up in zip(levels[-2::-1], ups[::-1], strict=True):
            known = (level.n0 + level.n1) > 0
            f, o = fixed[up], left[up]
            alone = np.where(known, f + o * level.estimate, alone[up])
            # unmet here: the path ends, so nothing is left open
            fixed = np.where(known, f + o * level.share * level.estimate, alone)
            left = np.where(known, o * (1 - level.share), 0.0)
        self.fixed, self.left, self.alone = fixed, left, alone

    def finish(self, codes: np.ndarray, seen: np.ndarray, depth: int = DEPTH) -> np.ndarray:
        """Log10 probability of each code's byte in its context."""
        symbols = codes & 255
        context = codes >> (8 * (depth - TOP + 1))
        total = np.zeros(len(codes))
        for j in range(8):
            at = np.searchsorted(self.keys, context << 8 | (1 << j) | (symbols >> (8 - j)))
            p = seen[j]
            one = np.where(np.isnan(p), self.alone[at], self.fixed[at] + self.left[at] * np.nan_to_num(p))
            total += np.log10(np.where((symbols >> (7 - j)) & 1, one, 1 - one))
        return total


def in_training(doc_id: int | None) -> bool:
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % FOLDS != HELD_OUT


def _id(value: float | int | None) -> int | None:
    """An id from an array that pandas may have turned to floats."""
    return None if value is None or value != value else int(value)


#: Rows of several steps' counts that are held before they are merged.
HELD = 3 << 19


def _add(parts: list[tuple[np.ndarray, np.ndarray]], codes: np.ndarray, weights: np.ndarray) -> None:
    """Append the counts of a step's codes, merging what is held when it grows long."""
    place, distinct = pd.factorize(codes)
    parts.append((distinct, np.bincount(place, weights, len(distinct))))
    if len(parts) > 2 and sum(len(p[0]) for p in parts) > HELD:
        parts[:] = [_merged(parts)]


def _merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes, sorted, and their counts, from those of several steps."""
    distinct, place = _group(np.concatenate([codes for codes, _ in parts]))
    return distinct, np.bincount(place, np.concatenate([n for _, n in parts]), len(distinct))


def _word_counts(texts: list[bytes], train: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct word codes, sorted, and their training counts: 0 for those only in texts that are held out."""
    parts = []
    for step in _steps(texts):
        text_no, codes = hashing.words_of_texts(texts[step])
        _add(parts, codes, train[step][text_no])
    return _merged(parts)


def _steps(texts: list[bytes]) -> Iterator[slice]:
    return hashing.steps(texts, STEP_BYTES)


_BLOCK_ROWS = "kind int, block long, code long, n long, ids array<long>, texts binary"
_BLOCK_ARROW = pa.schema(
    [("kind", pa.int32()), ("block", pa.int64()), ("code", pa.int64()), ("n", pa.int64()), ("ids", pa.list_(pa.int64())), ("texts", pa.binary())]
)
_DOCS, _CODES, _WORDS = 0, 1, 2
_PACKED_DOCS = 256


def _block_rows(block: int, ids: list[int | None], texts: list[bytes]) -> Iterator[pa.RecordBatch]:
    """A block's packed documents, its distinct codes and its distinct words, with their training counts."""
    train = np.fromiter((in_training(i) for i in ids), bool, len(ids))

    def frame(kind: int, **columns) -> pa.RecordBatch:
        n = len(next(iter(columns.values())))
        columns |= {"kind": np.full(n, kind, np.int32), "block": np.full(n, block, np.int64)}
        return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) if f.name in columns else pa.nulls(n, f.type) for f in _BLOCK_ARROW], schema=_BLOCK_ARROW)

    squeeze = zstandard.ZstdCompressor(level=1).compress
    starts = range(0, len(ids), _PACKED_DOCS)
    yield frame(
        _DOCS,
        ids=[ids[i : i + _PACKED_DOCS] for i in starts],
        texts=[squeeze(b"\n".join(texts[i : i + _PACKED_DOCS])) for i in starts],
    )
    parts = []
    for step in _steps(texts):
        codes, first = gram_codes(texts[step])
        sizes = np.diff(np.append(first, len(codes)))
        _add(parts, codes, np.repeat(train[step], sizes))
    distinct, n = _merged(parts)
    del parts
    yield frame(_CODES, code=distinct, n=n.astype(np.int64))
    distinct, n = _word_counts(texts, train)
    pa.default_memory_pool().release_unused()
    yield frame(_WORDS, code=distinct.view(np.int64), n=n.astype(np.int64))


def blocks(docs: DataFrame) -> DataFrame:
    """Documents packed into blocks, with each block's distinct codes and words; materialised."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int | None] = []
        texts: list[bytes] = []
        size, block = 0, None
        for slice_, here in hashing.documents(batches):
            if block is None:
                block = slice_.column("part")[0].as_py() << 32
            for doc_id, text in zip(slice_.column("doc_id").to_pylist(), here, strict=True):
                ids.append(doc_id)
                texts.append(normalise(text))
                size += len(texts[-1])
                if size >= BLOCK_BYTES:
                    yield from _block_rows(block, ids, texts)
                    ids, texts, size, block = [], [], 0, block + 1
        if ids:
            yield from _block_rows(block, ids, texts)

    slim = docs.select(F.spark_partition_id().alias("part"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    return materialize(slim.mapInArrow(run, _BLOCK_ROWS))


def _by_subtree(codes: DataFrame, work, schema: str) -> DataFrame:
    """``work(codes, counts)`` on whole three-byte subtrees of distinct (code, n) rows in code order."""
    top3 = F.shiftright("code", 8 * (DEPTH - 3 + 1))
    dealt = codes.select("code", "n").repartition(shuffle_width(codes.sparkSession), top3)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        rows = 0
        for pdf in batches:
            held.append(pdf)
            rows += len(pdf)
            if rows >= BATCH:
                whole = pd.concat(held, ignore_index=True)
                top = whole["code"].to_numpy() >> (8 * (DEPTH - 3 + 1))
                cut = int(np.searchsorted(top, top[-1]))
                if cut:
                    yield work(whole["code"].to_numpy()[:cut], whole["n"].to_numpy()[:cut])
                held, rows = [whole.iloc[cut:]], len(whole) - cut
        if rows:
            whole = pd.concat(held, ignore_index=True)
            yield work(whole["code"].to_numpy(), whole["n"].to_numpy())
        held.clear()
        trim()

    return dealt.sortWithinPartitions("code").mapInPandas(run, schema)


def code_scores(codes: DataFrame) -> DataFrame:
    """(code, value): log10 probability of every distinct code under the whole model."""

    def count(distinct: np.ndarray, n: np.ndarray) -> pd.DataFrame:
        context, decision, n0, n1, children = subtree(distinct, n)[1]
        return pd.DataFrame({"context": context, "decision": decision, "n0": n0, "n1": n1, "children": children})

    # counted over all blocks first: a subtree is at most 2**24 codes, however many blocks have them
    whole = materialize(codes.groupBy("code").agg(F.sum("n").alias("n")))
    sweep_shuffles(codes.sparkSession)
    nodes = _by_subtree(whole, count, "context long, decision long, n0 double, n1 double, children double")
    sums = [F.sum(c).alias(c) for c in ("n0", "n1", "children")]
    rows = nodes.groupBy("context", "decision").agg(*sums).toPandas()  # at most 2**16 contexts of 255 decisions
    sweep_shuffles(codes.sparkSession)
    upper = codes.sparkSession.sparkContext.broadcast(Upper(*(rows[c].to_numpy() for c in rows.columns)))

    def score(distinct: np.ndarray, n: np.ndarray) -> pd.DataFrame:
        return pd.DataFrame({"code": distinct, "value": upper.value.finish(distinct, subtree(distinct, n)[0])})

    return materialize(_by_subtree(whole, score, "code long, value double"))


def score_documents(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every document."""
    packed = blocks(docs)
    words = packed.filter(F.col("kind") == _WORDS).select("block", "code", "n")
    totals = materialize(words.groupBy("code").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("blocks")))
    docs_in = packed.filter(F.col("kind") == _DOCS).select("block", "ids", "texts")
    learns = F.pmod(F.crc32(F.coalesce(F.col("id").cast("string"), F.lit("")).cast("binary")), F.lit(FOLDS)) != HELD_OUT
    ends = docs_in.select(F.explode("ids").alias("id")).filter(learns).count()
    once = totals.agg(F.sum("total").alias("n"), F.count_if(F.col("total") > 0).alias("v")).first()
    total, kinds = (once["n"] or 0) + ends, once["v"] + (ends > 0)
    smooth = total + kinds + 1
    sweep_shuffles(docs.sparkSession)
    codes = packed.filter(F.col("kind") == _CODES).select("block", "code", "n")
    scores = code_scores(codes)
    sweep_shuffles(docs.sparkSession)
    # A block knows its own counts: it is told those of words that other blocks have too.
    told = words.join(totals.filter("blocks > 1"), "code").filter("total <> n")
    used = codes.join(scores, "code").select(F.col("block").alias("b"), F.lit(_CODES).alias("kind"), "code", "value").unionByName(
        told.select(F.col("block").alias("b"), F.lit(_WORDS).alias("kind"), "code", F.col("total").cast("double").alias("value"))
    )
    names = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]

    def score(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        trim()  # what the group before held
        is_code = right["kind"].to_numpy() == _CODES
        value, code = right["value"].to_numpy(), right["code"].to_numpy()
        known_codes = code[is_code]
        order = np.argsort(known_codes)
        known_codes, logs = known_codes[order], value[is_code][order]
        end_log = float(np.log10((ends + 1) / smooth))
        expand = zstandard.ZstdDecompressor().decompress
        ids = [_id(i) for some in left["ids"] for i in some]
        texts = [t for blob in left["texts"] for t in expand(blob).split(b"\n")]
        train = np.fromiter((in_training(i) for i in ids), bool, len(ids))
        known_words, counts = _word_counts(texts, train)
        counts[np.searchsorted(known_words, code[~is_code].view(np.uint64))] = value[~is_code]
        word_logs = np.log10((counts + 1) / smooth)
        out = []
        for step in _steps(texts):
            here = texts[step]
            text_no, word = hashing.words_of_texts(here)
            place, distinct = pd.factorize(word)
            at = np.searchsorted(known_words, distinct)[place]
            grams, first = gram_codes(here)
            place, distinct = pd.factorize(grams)
            found = np.add.reduceat(logs[np.searchsorted(known_codes, distinct)][place], first)
            n = len(here)
            known = np.bincount(text_no, counts[at] > 0, n).astype(np.int64) + (ends > 0)
            base = np.bincount(text_no, word_logs[at], n) + end_log
            tokens = np.bincount(text_no, minlength=n) + 1
            frame = {"doc_id": pd.array(ids[step], "Int64"), "held_out": ~train[step], "n_tokens": tokens, "n_known": known, "train_tokens": total}
            out.append(pd.DataFrame(frame | {"base_score": base, "score": found}))
        return pd.concat(out, ignore_index=True)[names]

    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return docs_in.groupBy("block").cogroup(used.groupBy("b")).applyInPandas(score, schema)


def op5_ctw_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Model and baseline scores of all ``documents``, learned from those that are not held out."""
    return score_documents(load(spark, sf_dir, "documents"))
