"""Line-first quality rules.

Every line is judged on its own (symbol noise, navigation bars, shouting, boilerplate phrases, an exact
repeat of an earlier line); failing lines are cut out, and the document is rejected when the cut takes more
than ``max_loss`` of its characters. Two document-level base rules (too few words, too much repeated
phrasing) reject outright.

Defined results: a null or empty text has no words, loses nothing and fails the word minimum; ties and
repeated rows give one result row per input row; extra columns of the input are kept by ``clean`` and
ignored by ``measure``.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator
from operator import eq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kmergraph.llm.common import load, plain_strings, trim

SYMBOLS = "#*$%&|<>"
WHITE = " \t\n\v\f\r"
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
WINDOW = 8
#: Share of a document's characters that the line rules may take.
MAX_LOSS = 0.4

#: Phrases that mark a short line as boilerplate, lower case (fixed values).
BOILERPLATE = (
    "all rights reserved", "terms of use", "terms of service", "privacy policy", "cookie", "enable javascript",
    "sign in", "sign up", "log in", "login", "subscribe", "newsletter", "copyright", "©", "lorem ipsum",
    "click here", "read more", "share this", "share on", "licensed under", "released under the",
    "this work is licensed",
)
#: A boilerplate line has at most this many words: longer ones are prose that mentions the phrase.
BOILERPLATE_WORDS = 30
_NOISY = re.compile(rf"[{re.escape(SYMBOLS)}]")


def line_failure(line: str, seen: set[str], noisy: bool = True, stock: bool = True) -> str | None:
    """Name of the first rule that a line with words fails, else None.

    ``seen`` holds the earlier lines; ``noisy`` and ``stock`` say whether the text has any symbol or
    boilerplate phrase at all, which spares clean texts those two rules.
    """
    words = line.split()
    n = len(words)
    if n >= 3 and line in seen:
        return "repeat"
    if noisy and n >= 3 and sum(1 for w in words if _NOISY.search(w)) > 0.3 * n:
        return "navigation" if line.count("|") > 0.2 * n else "symbols"
    if n >= 5:
        if sum(map(str.isupper, words)) > 0.6 * n:
            return "shouting"
        if sum(map(eq, words, words[1:])) > 0.5 * n:
            return "stutter"
        if ("!" in line or "?" in line) and sum(w.endswith(("!", "?")) for w in words) > 0.5 * n:
            return "punctuation"
    if stock and n <= BOILERPLATE_WORDS:
        low = line.lower()
        if any(phrase in low for phrase in BOILERPLATE):
            return "boilerplate"
    return None


def clean_lines(text: str) -> tuple[str, int]:
    """Text without its failing lines, and the characters cut (line ends not counted)."""
    seen: set[str] = set()
    kept, cut = [], 0
    low = text.lower()
    noisy, stock = bool(_NOISY.search(text)), any(phrase in low for phrase in BOILERPLATE)
    for line in text.split("\n"):
        if line.strip(WHITE) and line_failure(line, seen, noisy, stock):
            cut += len(line)
        else:
            kept.append(line)
        seen.add(line)
    return "\n".join(kept), cut


def repeated_words(words: list[bytes]) -> int:
    """Words inside any 8-word window that the text holds at least twice, by exact rank doubling."""
    n = len(words)
    if n < WINDOW + 1:
        return 0
    ids: defaultdict[bytes, int] = defaultdict()
    ids.default_factory = ids.__len__
    ranks = np.array([ids[w] for w in words])
    step = 1
    while step < WINDOW:
        pairs = ranks[:-step] * (n + 1) + ranks[step:]
        _, ranks = np.unique(pairs, return_inverse=True)
        if ranks.max() + 1 == len(ranks):
            return 0
        step *= 2
    hit = np.flatnonzero(np.bincount(ranks)[ranks] > 1)
    cover = np.zeros(n + 1, np.int64)
    np.add.at(cover, hit, 1)
    np.add.at(cover, hit + WINDOW, -1)
    return int((np.cumsum(cover[:-1]) > 0).sum())


def judge(text: str | None) -> tuple:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, loss, cleaned)."""
    text = text or ""
    words = text.encode("utf-8", "surrogatepass").split()
    n = len(words)
    word_chars = len(text) - sum(map(text.count, WHITE))
    symbols = sum(map(text.count, SYMBOLS))
    seen: set[str] = set()
    dup = 0
    for line in text.split("\n"):
        if line.strip(WHITE):
            dup += line in seen
            seen.add(line)
    repeat = repeated_words(words)
    failed = n < MIN_WORDS or 100 * repeat > MAX_REPEAT_PERCENT * n
    cleaned, cut = clean_lines(text)
    loss = cut / len(text) if text else 0.0
    return n, word_chars, symbols, dup, repeat, failed, not failed and loss <= MAX_LOSS, loss, cleaned


_MEASURES = (
    "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "base_failed boolean, kept boolean, loss double"
)
_NAMES = [c.split()[0] for c in _MEASURES.split(", ")]


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: the rule counts, base verdict, final verdict and share of text lost."""
    slim = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = [judge(t)[:-1] for t in pdf["text"]]
            out = pd.DataFrame(rows, columns=_NAMES)
            out.insert(0, "doc_id", pdf["doc_id"].array)
            yield out

    kind = slim.schema["doc_id"].dataType.simpleString()
    return slim.mapInPandas(run, f"doc_id {kind}, {_MEASURES}")


def clean(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Kept documents with their failing lines cut out, in the input's columns (``n_chars`` follows)."""
    schema = docs.schema

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            judged = [judge(t) for t in pdf[text_col]]
            kept = np.fromiter((j[-3] for j in judged), bool, len(judged))
            out = plain_strings(pdf)[kept].copy()
            out[text_col] = [j[-1] for j, k in zip(judged, kept, strict=True) if k]
            if "n_chars" in out.columns:
                out["n_chars"] = np.fromiter((len(j[-1]) for j, k in zip(judged, kept, strict=True) if k), np.int64, len(out))
            if len(out):
                yield out
            del pdf, judged, out
            trim()

    return docs.mapInPandas(run, schema)


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rule counts and verdict for the whole of ``documents``."""
    return measure(load(spark, sf_dir, "documents"))
