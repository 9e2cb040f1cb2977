"""Windows of reads, dealt by minimizer: equal windows meet in one bucket, while about a byte a window travels.

A chunk of letters is worked on at once in numpy. Runs of windows with one bucket travel as letters, two bits each; a
chunk whose windows repeat a lot travels as distinct codes with counts instead. Buckets are read as streams in order, so
a task holds the distinct windows of one bucket and a chunk of letters, however often a window occurs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Letters worked on at once.
CHUNK = 1 << 21
MINIMIZER = 9
#: Distinct windows a window, below which a chunk travels as counts.
REPEATED = 0.25
#: Buckets a shuffle partition: buckets stay small when partitions are not.
BUCKETS = 16

_CODES = np.full(256, 255, np.uint8)
_CODES[list(b"ACGT")] = range(4)
_ROW = "bucket int, tag string, runs binary, body binary"
_tables: dict[int, np.ndarray] = {}


def doubled(letters: np.ndarray, width: int, reverse: bool = False) -> np.ndarray:
    """Window codes from the codes of windows half as wide; reversed, the last letter of a window leads."""
    code, have = letters, 1
    done, got = None, 0
    n = len(letters) - width + 1
    while True:
        if width & have:
            part = code[got : got + n]
            if done is None:
                done = part
            elif reverse:
                done = part << np.uint64(2 * got) | done
            else:
                done = done << np.uint64(2 * have) | part
            got += have
        have *= 2
        if have > width:
            return done
        half = have // 2
        left, right = code[: len(code) - half], code[half:]
        code = right << np.uint64(2 * half) | left if reverse else left << np.uint64(2 * half) | right


def codes_at(letters: np.ndarray, width: int, strands: str = "single") -> np.ndarray:
    """Packed code of the window at every position, from letters 0 to 3; on two strands, of the smaller form."""
    letters = letters.astype(np.uint64)
    codes = doubled(letters, width)
    return np.minimum(codes, doubled(3 - letters, width, True)) if strands == "double" else codes


def pieces(s: bytes | None, width: int, letters: int) -> Iterator[bytes]:
    """A sequence, or parts of a long one that share ``width`` - 1 letters; none if it has no window."""
    for at in range(0, len(s or b"") - width + 1, letters):
        yield s[at : at + letters + width - 1]


def chunks(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[str | None, list[bytes]]]:
    """(tag, sequences) of about ``CHUNK`` letters each, from (seq, tag) rows."""
    held: dict[str | None, list[bytes]] = {}
    size: dict[str | None, int] = {}
    for batch in batches:
        for s, tag in zip(batch.column(0).cast(pa.binary()).to_pylist(), batch.column(1).to_pylist()):
            for part in pieces(s, width, CHUNK):
                held.setdefault(tag, []).append(part)
                size[tag] = size.get(tag, 0) + len(part)
                if size[tag] >= CHUNK:
                    del size[tag]
                    yield tag, held.pop(tag)
        if sum(size.values()) >= 8 * CHUNK:
            yield from held.items()
            held, size = {}, {}
    yield from held.items()


def _letters(seqs: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Letters of the joined sequences and which windows are whole."""
    letters = _CODES[np.frombuffer(b"-".join(seqs) + b"-", np.uint8)]
    n = max(0, len(letters) - width + 1)
    bad = np.cumsum(np.append(0, letters == 255), dtype=np.int32)
    return letters & 3, bad[width:] == bad[:n]


def _table(m: int) -> np.ndarray:
    """Order of the m-mers: a mixed number, the same for both strands and different for all others."""
    if m not in _tables:
        mers, back = np.arange(4**m, dtype=np.uint32), np.zeros(4**m, np.uint32)
        for i in range(m):
            back = back << np.uint32(2) | (3 - (mers >> np.uint32(2 * i) & np.uint32(3)))
        x = np.minimum(mers, back) + np.uint32(1)
        for shift, factor in ((16, 0x7FEB352D), (15, 0x846CA68B)):
            x = (x ^ x >> np.uint32(shift)) * np.uint32(factor)
        _tables[m] = x ^ x >> np.uint32(16)
    return _tables[m]


def _m(width: int) -> int:
    return min(MINIMIZER, (width + 1) // 2)


def _bucket(low: np.ndarray, n: int) -> np.ndarray:
    """A minimum is a small number, so it is mixed once more."""
    x = (low ^ low >> np.uint32(15)) * np.uint32(0x2C1B3C6D)
    return ((x ^ x >> np.uint32(12)) % np.uint32(n)).astype(np.int32)


def buckets_at(letters: np.ndarray, width: int, n: int) -> np.ndarray:
    """Bucket of the window at every position."""
    m = _m(width)
    mers = np.zeros(len(letters) - m + 1, np.uint32)
    for i in range(m):
        mers = mers << np.uint32(2) | letters[i : len(letters) - m + 1 + i]
    low, have, span = _table(m)[mers], 1, width - m + 1
    while have < span:  # minima of windows twice as wide, the last two may overlap
        step = min(have, span - have)
        low = np.minimum(low[:-step], low[step:])
        have += step
    return _bucket(low, n)


def buckets_of(codes: np.ndarray, width: int, n: int) -> np.ndarray:
    """The same from codes."""
    m, table = _m(width), _table(_m(width))
    low = np.full(len(codes), 0xFFFFFFFF, np.uint32)
    for i in range(width - m + 1):
        np.minimum(low, table[codes >> np.uint64(2 * i) & np.uint64(4**m - 1)], out=low)
    return _bucket(low, n)


def counted(codes: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes in order, and how often they occur."""
    if counts is None:
        return np.unique(codes, return_counts=True)
    order = np.argsort(codes)
    codes = codes[order]
    at = np.flatnonzero(np.append(True, codes[1:] != codes[:-1])) if len(codes) else np.empty(0, np.int64)
    return codes[at], np.add.reduceat(counts[order], at) if len(at) else counts[:0]


def _repeats(codes: np.ndarray) -> bool:
    some = codes[codes * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(60) == 0]
    return len(np.unique(some)) < REPEATED * len(some)


def _cuts(keys: np.ndarray) -> np.ndarray:
    return np.append(np.flatnonzero(np.append(True, keys[1:] != keys[:-1])), len(keys))


def _packed(letters: np.ndarray) -> bytes:
    four = np.append(letters, np.zeros(-len(letters) % 4, np.uint8)).reshape(-1, 4)
    return (four[:, 0] << 6 | four[:, 1] << 4 | four[:, 2] << 2 | four[:, 3]).tobytes()


def _dealt(seqs: list[bytes], width: int, strands: str, n: int, combine: bool = True) -> Iterator[tuple[int, bytes | None, bytes]]:
    """(bucket, runs, body) of a chunk: letters of runs of windows; or codes, then counts, without runs."""
    letters, good = _letters(seqs, width)
    codes = codes_at(letters, width, strands)[good]
    if not len(codes):
        return
    if combine and _repeats(codes):
        codes, counts = counted(codes)
        to = buckets_of(codes, width, n)
        order = np.argsort(to, kind="stable")
        codes, counts, to = codes[order], counts[order].astype(np.uint32), to[order]
        cuts = _cuts(to)
        for a, b in zip(cuts[:-1], cuts[1:]):
            yield int(to[a]), None, codes[a:b].tobytes() + counts[a:b].tobytes()
        return
    del codes
    to, at = buckets_at(letters, width, n), np.flatnonzero(good)
    starts = np.append(True, (np.diff(at) != 1) | (np.diff(to[at]) != 0)) | (at % 65535 == 0)
    first = np.flatnonzero(starts)
    size = np.diff(np.append(first, len(at)))
    begin, to = at[first], to[at[first]]
    order = np.argsort(to, kind="stable")
    begin, size, to = begin[order], size[order], to[order]
    ends = np.cumsum(size + width - 1)
    letters = letters[np.repeat(begin - (ends - size - width + 1), size + width - 1) + np.arange(ends[-1])]
    cuts, size = _cuts(to), size.astype(np.uint16)
    for a, b in zip(cuts[:-1], cuts[1:]):
        yield int(to[a]), size[a:b].tobytes(), _packed(letters[ends[a - 1] if a else 0 : ends[b - 1]])


def _opened(rows: list[tuple[bytes | None, bytes]], width: int, strands: str) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes of rows of one bucket, and how often they occur."""
    found, number = [], []
    runs = [(np.frombuffer(r, np.uint16).astype(np.int64), b) for r, b in rows if r is not None]
    if runs:
        packed = np.frombuffer(b"".join(b for _, b in runs), np.uint8)
        letters = np.stack([packed >> 6, packed >> 4 & 3, packed >> 2 & 3, packed & 3], 1).ravel()
        size = np.concatenate([r for r, _ in runs])
        began = np.cumsum(size + width - 1) - (size + width - 1)
        # a row's letters begin at a byte
        own = np.array([r.sum() + len(r) * (width - 1) for r, _ in runs])
        began += np.repeat(np.cumsum([0, *(-own % 4)[:-1]]), [len(r) for r, _ in runs])
        upto = np.cumsum(size)
        codes, n = counted(codes_at(letters, width, strands)[np.repeat(began - (upto - size), size) + np.arange(upto[-1])])
        found, number = [codes], [n]
    for r, b in rows:
        if r is None:
            n = len(b) // 12
            found.append(np.frombuffer(b, np.uint64, n))
            number.append(np.frombuffer(b, np.uint32, n, 8 * n).astype(np.int64))
    if len(found) == 1:
        return found[0], number[0]
    return counted(np.concatenate(found), np.concatenate(number))


def windows_by_bucket(reads: DataFrame, width: int, strands: str = "single", tag: str | None = None, combine: bool = True) -> DataFrame:
    """(bucket, tag, runs, body): all windows of the reads (seq, and a string ``tag`` if asked), dealt to buckets.

    Without ``combine``, chunks that repeat a lot travel as letters too.
    """
    n = BUCKETS * int(reads.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for value, part in chunks(batches, width):
            rows = list(_dealt(part, width, strands, n, combine))
            columns = [[b for b, _, _ in rows], [value] * len(rows), [r for _, r, _ in rows], [x for _, _, x in rows]]
            types = (pa.int32(), pa.string(), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], ["bucket", "tag", "runs", "body"])

    return _tagged(reads, tag).mapInArrow(run, _ROW)


Finish = Callable[[dict[str | None, tuple[np.ndarray, np.ndarray]]], dict[str, np.ndarray]]


def by_bucket(rows: DataFrame, width: int, finish: Finish, schema: str, strands: str = "single") -> DataFrame:
    """``finish`` of every bucket's {tag: (distinct codes in order, their counts)}, as columns of ``schema``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, have, size = None, {}, {}, 0

        def settle() -> None:
            for tag, parts in held.items():
                new = _opened(parts, width, strands)
                old = have.get(tag)
                have[tag] = counted(*(np.concatenate(x) for x in zip(old, new))) if old else new
            held.clear()

        def out() -> pa.RecordBatch:
            settle()
            made = pa.RecordBatch.from_pydict(finish(have))
            have.clear()
            return made

        for batch in batches:
            for bucket, tag, r, b in zip(*(c.to_pylist() for c in batch.columns)):
                if bucket != at:
                    if at is not None:
                        yield out()
                    at, size = bucket, 0
                held.setdefault(tag, []).append((r, b))
                size += len(b) if r is not None else len(b) // 4
                if 4 * size > CHUNK:
                    settle()
                    size = 0
        if at is not None:
            yield out()

    return rows.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, schema)


def counts(reads: DataFrame, width: int, strands: str = "single", above: int = 0, combine: bool = True) -> DataFrame:
    """(kp1, cov): codes of all windows that occur more than ``above`` times."""

    def finish(found):
        codes, n = found[None]
        kept = n > above
        return {"kp1": codes[kept].view(np.int64), "cov": n[kept].astype(np.int64)}

    return by_bucket(windows_by_bucket(reads, width, strands, combine=combine), width, finish, "kp1 long, cov long", strands)


def text(codes: np.ndarray, width: int) -> pa.Array:
    """The windows of codes as strings."""
    letters = np.empty((len(codes), width), np.uint8)
    for i in range(width):
        letters[:, width - 1 - i] = np.frombuffer(b"ACGT", np.uint8)[(codes >> np.uint64(2 * i) & np.uint64(3)).astype(np.uint8)]
    ends = np.arange(len(codes) + 1, dtype=np.int32) * width
    return pa.StringArray.from_buffers(len(codes), pa.py_buffer(ends), pa.py_buffer(letters))


def spelled(df: DataFrame, width: int, *columns: str) -> DataFrame:
    """``df`` with the codes of some columns, none of them null, as strings; in numpy, a column of letters at a time."""
    names, kinds = df.columns, dict(df.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [text(x.to_numpy().view(np.uint64), width) if c in columns else x for c, x in zip(names, batch.columns)]
            yield pa.RecordBatch.from_arrays(made, names)

    return df.mapInArrow(run, ", ".join(f"{c} {'string' if c in columns else kinds[c]}" for c in names))


def _marked(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[str | None, np.ndarray]]:
    """(tag, flags): which of all possible windows (width <= 12) a task has; a task holds 16 tags' flags at most."""
    flags: dict[str | None, np.ndarray] = {}
    for tag, part in chunks(batches, width):
        if tag not in flags and len(flags) == 16:
            yield from flags.items()
            flags = {}
        letters, good = _letters(part, width)
        flags.setdefault(tag, np.zeros(4**width, bool))[codes_at(letters, width)[good]] = True
    yield from flags.items()


def _tagged(reads: DataFrame, tag: str | None) -> DataFrame:
    return reads.select("seq", (F.col(tag).cast("string") if tag else F.lit(None).cast("string")).alias("tag"))


def seen(reads: DataFrame, width: int, tag: str | None = None) -> DataFrame:
    """(tag, kmer): windows of at most 12 letters, each once a task and tag."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for value, flags in _marked(batches, width):
            codes = np.flatnonzero(flags).astype(np.uint64)
            for i in range(0, len(codes), 1 << 18):
                part = codes[i : i + (1 << 18)]
                yield pa.RecordBatch.from_arrays([pa.array([value] * len(part), pa.string()), text(part, width)], ["tag", "kmer"])

    return _tagged(reads, tag).mapInArrow(run, "tag string, kmer string")


#: Bits of a bitmap as Spark's bitmap functions have them.
_BITS = 8 * 4096


def bitmaps(reads: DataFrame, width: int, tag: str | None = None) -> DataFrame:
    """(tag, part, bits): the windows of :func:`seen` as bitmaps of a task; ``part`` counts them by code."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for value, flags in _marked(batches, width):
            rows = np.append(flags, np.zeros(-len(flags) % _BITS, bool)).reshape(-1, _BITS)
            used = np.flatnonzero(rows.any(1))
            bits = [np.packbits(rows[i], bitorder="little").tobytes() for i in used]
            columns = [pa.array([value] * len(used), pa.string()), pa.array(used, pa.int32()), pa.array(bits, pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, ["tag", "part", "bits"])

    return _tagged(reads, tag).mapInArrow(run, "tag string, part int, bits binary")
