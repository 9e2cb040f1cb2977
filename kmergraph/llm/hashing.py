"""64-bit codes of words, for whole batches of texts at once.

A word's code is a polynomial of its bytes modulo 2**64, taken from prefix sums over the batch, mixed with the word's
length. It depends on the word alone. Words longer than ``CHUNK`` bytes get a plain hash instead.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

from kmergraph.llm.common import trim

LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
#: Bytes of text that share one prefix sum, and the longest word coded by it.
CHUNK = 1 << 18
#: Bytes of text worked on at once.
STEP = 8 << 20
_BASE = 0x9E3779B97F4A7C15
_WHITE = np.zeros(256, bool)
_WHITE[[9, 10, 11, 12, 13, 32]] = True
_tables: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers() -> list[np.ndarray]:
    """Powers of the base and of its inverse, up to two chunks."""
    if not _tables:
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            _tables.append(np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(2 * CHUNK, base, np.uint64)])))
    return _tables


def utf8(text: str | None) -> bytes:
    return text.encode("utf-8", "surrogatepass") if text else b""


def documents(batches: Iterator[pa.RecordBatch], rows: int = 1024) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Slices of batches with a ``text`` column, and their texts as UTF-8; a null text is empty.

    Texts stay in Arrow's buffers until their slice is worked on, so a worker holds few of them twice.
    """
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            part = batch.slice(at, rows)
            yield part, [t or b"" for t in part.column("text").cast(pa.large_binary()).to_pylist()]
        del batch
        trim()


def steps(texts: list[bytes], size: int = STEP) -> Iterator[slice]:
    """Slices of about ``size`` bytes."""
    start = total = 0
    for i, text in enumerate(texts):
        total += len(text) + 1
        if total >= size:
            yield slice(start, i + 1)
            start, total = i + 1, 0
    if start < len(texts):
        yield slice(start, len(texts))


def word_codes(data: np.ndarray, white: np.ndarray = _WHITE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first byte, byte past the last, code) of every word of a buffer; ``white`` tells which bytes part words."""
    blank = np.ones(len(data) + 2, bool)
    blank[1:-1] = white[data]
    edges = np.flatnonzero(blank[1:] != blank[:-1])
    starts, ends = edges[::2], edges[1::2]
    sizes = ends - starts
    codes = np.empty(len(starts), np.uint64)
    powers, inverses = _powers()
    long = np.flatnonzero(sizes > CHUNK)
    for i in long.tolist():
        codes[i] = xxhash.xxh64_intdigest(data[starts[i] : ends[i]].tobytes())
    edges = np.concatenate([[-1], long, [len(starts)]])
    for low, high in zip((edges[:-1] + 1).tolist(), edges[1:].tolist(), strict=True):
        at = low
        while at < high:
            first = int(starts[at])
            to = min(high, max(at + 1, int(np.searchsorted(ends, first + CHUNK, "right"))))
            span = data[first : int(ends[to - 1])].astype(np.uint64)
            sums = np.zeros(len(span) + 1, np.uint64)
            np.cumsum((span + np.uint64(1)) * powers[: len(span)], out=sums[1:])
            s, e = starts[at:to] - first, ends[at:to] - first
            codes[at:to] = (sums[e] - sums[s]) * inverses[s]
            at = to
    return starts, ends, mix(codes + sizes.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def words_of_texts(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(text, code) of every word of the texts, in order."""
    sizes = np.fromiter(map(len, texts), np.int64, len(texts)) + 1
    starts, _, codes = word_codes(np.frombuffer(b"\n".join(texts), np.uint8))
    return np.searchsorted(np.cumsum(sizes), starts, "right"), codes


def chained(codes: np.ndarray, width: int) -> np.ndarray:
    """Code of each run of ``width`` codes, from every place on."""
    found = codes[: len(codes) - width + 1].copy()
    for i in range(1, width):
        found = mix(found * np.uint64(_BASE) + codes[i : len(codes) - width + 1 + i])
    return found
