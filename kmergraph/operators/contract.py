"""Path contraction: edges are dealt by the minimizers of their vertices, so neighbours mostly meet, and runs of unambiguous
vertices become segments.

An edge inside a bucket travels once, and one that is a letter's step as eight bytes. A segment is one row, its members
letters (see ``members``); only segments take part in pointer doubling, and members then read their ends off their
segment. A segment has two outward ends (vertex, port); its A end gives it its id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kmergraph.operators import superkmers
from kmergraph.storage import materialize

#: Rows that are contracted at once; a bucket is never divided.
ROWS = 1 << 19

#: Half-edges that are dealt at once.
HELD = 1 << 20

_SEGMENT = "a_port int, b long, b_port int, n long, low long, a_nbr long, a_nbr_port int, b_nbr long, b_nbr_port int"
#: Members in order from the A end: the letters after the first one, or, where the next is no letter's step, ids and port_a.
_MEMBERS = "steps binary, members array<long>, ports binary"
_TYPES = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary(), "array<long>": pa.list_(pa.int64())}
_NEAR, _OUT, _IN, _OTHER = range(4)


def _doubled(to: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(end, hops, left) of every pointer; ``left`` are those on cycles."""
    inner = to >= 0
    end, hops = np.where(inner, to, np.arange(len(to))), inner.astype(np.int64)
    active = np.flatnonzero(inner)
    active = active[inner[end[active]]]
    while len(active):
        by = end[active]
        hops[active] += hops[by]
        end[active] = end[by]
        still = active[inner[end[active]]]
        if len(still) == len(active):  # pointers of a path finish in every round
            return end, hops, active
        active = still
    return end, hops, active


def segments_of(vid: np.ndarray, port: np.ndarray, nbr: np.ndarray, nbr_port: np.ndarray) -> dict[str, np.ma.MaskedArray | np.ndarray]:
    """Columns of members and, on the row of each segment's A end, of segments, from links (a row of port -1: a vertex)."""
    ids = np.unique(vid)
    to = np.full(2 * len(ids), -1)
    there, there_port, linked = np.zeros(len(to), np.int64), np.zeros(len(to), np.int32), np.zeros(len(to), bool)
    own = port >= 0
    state = 2 * np.searchsorted(ids, vid[own]) + port[own]
    there[state], there_port[state], linked[state] = nbr[own], nbr_port[own], True
    at = np.minimum(np.searchsorted(ids, nbr[own]), len(ids) - 1)
    near = ids[at] == nbr[own]
    to[state[near]] = 2 * at[near] + 1 - nbr_port[own][near]
    while True:
        end, hops, left = _doubled(to)
        if not len(left):
            break
        # cycles inside are cut before their smallest vertex; the cut is a link from one end to the other
        low, step = np.arange(len(to)) >> 1, to.copy()
        for _ in range(len(left).bit_length() + 1):
            low[left], step[left] = np.minimum(low[left], low[step[left]]), step[step[left]]
        starts = 2 * np.unique(low[left])
        others = to[starts] ^ 1
        to[starts] = to[others] = -1
    end, hops = end.reshape(-1, 2), hops.reshape(-1, 2)
    turned = end[:, 1] < end[:, 0]
    a, b = np.where(turned, end[:, 1], end[:, 0]), np.where(turned, end[:, 0], end[:, 1])
    to_a, to_b = np.where(turned, hops[:, 1], hops[:, 0]), np.where(turned, hops[:, 0], hops[:, 1])
    first = a >> 1 == np.arange(len(ids))
    low = np.full(len(ids), len(ids))
    np.minimum.at(low, a >> 1, np.arange(len(ids)))
    columns = {"vid": ids, "seg": ids[a >> 1], "to_a": to_a, "to_b": to_b, "port_a": turned.astype(np.int32)}
    of_segment = {"a_port": a & 1, "b": ids[b >> 1], "b_port": b & 1, "n": to_a + to_b + 1, "low": ids[np.minimum(low, len(ids) - 1)]}
    columns |= {name: np.ma.array(x, mask=~first) for name, x in of_segment.items()}
    for name, e in (("a", a), ("b", b)):
        mask = ~(first & linked[e])
        columns |= {f"{name}_nbr": np.ma.array(there[e], mask=mask), f"{name}_nbr_port": np.ma.array(there_port[e], mask=mask)}
    return columns


def _packed(columns: list[np.ndarray], k: int, n: int) -> Iterator[tuple[int, int, bytes]]:
    """(bucket, kind, body) of half-edges (a row of port -1: a vertex)."""
    vid, port, nbr, nbr_port = columns
    own, there = vid.view(np.uint64), nbr.view(np.uint64)
    to, alone = superkmers.buckets_of(own, k, n), port < 0
    near = ~alone & (vid != nbr) & (superkmers.buckets_of(there, k, n) == to)
    # both halves of an edge inside a bucket travel as one row
    kept = ~near | (vid < nbr)
    vid, port, nbr, nbr_port, own, there, to, near = (x[kept] for x in (vid, port, nbr, nbr_port, own, there, to, near))
    mask, two = np.uint64(4**k - 1), np.uint64(2)
    kmers = (own <= mask) & (there <= mask)
    outward, inward = (kmers & (port == p) & (nbr_port == 1 - p) & (a << two & mask == b & ~np.uint64(3)) for p, a, b in ((1, own, there), (0, there, own)))
    code = np.where(outward, own << two | there & np.uint64(3), there << two | own & np.uint64(3))
    kind = np.where(outward | inward, np.where(near, _NEAR, np.where(outward, _OUT, _IN)), _OTHER)
    order = np.argsort(4 * to.astype(np.int64) + kind, kind="stable")
    key = 4 * to.astype(np.int64)[order] + kind[order]
    cuts = np.append(np.flatnonzero(np.append(True, key[1:] != key[:-1])), len(key)) if len(key) else []
    for a, b in zip(cuts[:-1], cuts[1:]):
        at = order[a:b]
        if kind[at[0]] != _OTHER:
            body = code[at].tobytes()
        else:
            flags = (port[at] & 1) | (nbr_port[at] & 1) << 1 | near[at].astype(int) << 2 | (port[at] < 0).astype(int) << 3
            body = vid[at].tobytes() + nbr[at].tobytes() + flags.astype(np.uint8).tobytes()
        yield int(key[a] >> 2), int(key[a] & 3), body


def _unpacked(rows: list[tuple[int, bytes]], k: int) -> list[np.ndarray]:
    """Columns vid, port, nbr, nbr_port of all half-edges of the vertices of some buckets."""
    found: list[list[np.ndarray]] = []
    for kind in range(4):
        bodies = [b for x, b in rows if x == kind]
        if kind != _OTHER and bodies:
            code = np.frombuffer(b"".join(bodies), np.uint64)
            p, s = (code >> np.uint64(2)).view(np.int64), (code & np.uint64(4**k - 1)).view(np.int64)
            zero, one = np.zeros(len(code), np.int32), np.ones(len(code), np.int32)
            found += [[p, one, s, zero]] if kind != _IN else []
            found += [[s, zero, p, one]] if kind != _OUT else []
        for body in bodies if kind == _OTHER else []:
            n = len(body) // 17
            vid, nbr, flags = np.frombuffer(body, np.int64, n), np.frombuffer(body, np.int64, n, 8 * n), np.frombuffer(body, np.uint8, n, 16 * n).astype(np.int32)
            port, nbr_port, twin = np.where(flags & 8, -1, flags & 1), flags >> 1 & 1, flags & 4 > 0
            found += [[vid, port, nbr, nbr_port], [nbr[twin], nbr_port[twin], vid[twin], port[twin]]]
    return [np.concatenate(c) for c in zip(*found)]


def _of_half_edges(vid: np.ndarray, port: np.ndarray, nbr: np.ndarray, nbr_port: np.ndarray, k: int) -> tuple[dict[str, np.ma.MaskedArray | np.ndarray], dict[str, pa.Array]]:
    """Columns of segments, and of their members, from all half-edges of some vertices."""
    ids, at = np.unique(vid, return_inverse=True)
    real = port >= 0
    degrees = np.bincount(2 * at[real] + port[real], minlength=2 * len(ids)).reshape(-1, 2)
    plain = (degrees.sum(1) <= 1) | (degrees == 1).all(1)
    pos = np.minimum(np.searchsorted(ids, nbr), len(ids) - 1)
    inner = real & plain[at] & ((ids[pos] != nbr) | plain[pos]) & ~((vid == nbr) & (port == nbr_port))
    alone = ids[plain]
    none = np.zeros(len(alone), np.int64)
    found = segments_of(*(np.concatenate(x) for x in ((alone, vid[inner]), (none - 1, port[inner]), (none, nbr[inner]), (none, nbr_port[inner]))))
    order = np.lexsort((found["to_a"], found["seg"]))
    heads = np.flatnonzero(~np.ma.getmaskarray(found["b"]))
    ids, ports, n = found["vid"][order].view(np.uint64), found["port_a"][order], np.ma.getdata(found["n"])[heads]
    begin = np.cumsum(n) - n
    first = np.zeros(len(ids), bool)
    first[begin] = True
    before, mask, two, top = np.roll(ids, 1), np.uint64(4**k - 1), np.uint64(2), np.uint64(2 * k - 2)
    letter = np.where(ports == 0, ids & np.uint64(3), ids >> top)
    step = np.where(ports == 0, before << two & mask | letter, before >> two | (letter & np.uint64(3)) << top)
    good = (ids <= mask) & (first | ((before <= mask) & (step == ids) & (ports == np.roll(ports, 1))))
    good = np.logical_and.reduceat(good, begin) if len(begin) else good
    each = np.repeat(good, n)

    def lists(size: np.ndarray) -> pa.Array:
        return pa.array(np.append(0, np.cumsum(size)), pa.int32())

    null = pa.array(good)
    steps = pa.BinaryArray.from_buffers(pa.binary(), len(n), [None, lists(np.where(good, n - 1, 0)).buffers()[1], pa.py_buffer(letter[each & ~first].astype(np.uint8).tobytes())])
    turns = pa.BinaryArray.from_buffers(pa.binary(), len(n), [None, lists(np.where(good, 0, n)).buffers()[1], pa.py_buffer(ports[~each].astype(np.uint8).tobytes())])
    whole = pa.ListArray.from_arrays(lists(np.where(good, 0, n)), pa.array(ids[~each].view(np.int64)))
    members = {"steps": pc.if_else(null, steps, None), "members": whole, "ports": turns}
    return {c: found[c][heads] for c in ["seg", *(x.split()[0] for x in _SEGMENT.split(", "))]}, members


def contracted(half: DataFrame, alone: DataFrame | None, k: int) -> DataFrame:
    """Segments of the unambiguous vertices of half-edges, and of vertices without any (``alone``), a row each: (seg, ...), see
    ``_SEGMENT`` and ``_MEMBERS``. A neighbour in another bucket may be a junction: then no segment begins there."""
    n = superkmers.BUCKETS * int(half.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = half.select("vid", F.col("port").cast("int"), "nbr", F.col("nbr_port").cast("int"))
    if alone is not None:
        rows = rows.unionByName(alone.select("vid", F.lit(-1).alias("port"), F.lit(0).cast("long").alias("nbr"), F.lit(0).alias("nbr_port")))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def out() -> pa.RecordBatch:
            made = list(_packed([np.concatenate(c) for c in zip(*held)], k, n))
            held.clear()
            types = (pa.int32(), pa.int32(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in made], t) for i, t in enumerate(types)], ["bucket", "kind", "body"])

        for batch in batches:
            held.append([c.to_numpy() for c in batch.columns])
            size += batch.num_rows
            if size >= HELD:
                yield out()
                size = 0
        if size:
            yield out()

    schema = f"seg long, {_SEGMENT}, {_MEMBERS}"
    fields = [(c.split()[0], _TYPES[c.split()[1]]) for c in schema.split(", ")]

    def made(held: list[tuple[int, bytes]]) -> Iterator[pa.RecordBatch]:
        found, members = _of_half_edges(*_unpacked(held, k), k)
        table = [members[c].cast(t) if c in members else pa.array(np.ma.getdata(found[c]), t, mask=np.ma.getmaskarray(found[c])) for c, t in fields]
        whole = pa.RecordBatch.from_arrays(table, [c for c, _ in fields])
        for i in range(0, whole.num_rows, 1 << 14):
            yield whole.slice(i, 1 << 14)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, last = [], 0, None
        for batch in batches:
            for bucket, kind, body in zip(*(c.to_pylist() for c in batch.columns)):
                if size >= ROWS and bucket != last:
                    yield from made(held)
                    held, size = [], 0
                held.append((kind, body))
                size, last = size + len(body) // (17 if kind == _OTHER else 8), bucket
        if held:
            yield from made(held)

    dealt = rows.mapInArrow(deal, "bucket int, kind int, body binary")
    return materialize(dealt.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, schema))


def _opened(batch: pa.RecordBatch, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, vid, port_a, hops to the A end) of all members of rows of segments, by row and then in order from A."""
    column = lambda c: batch.column(batch.schema.get_field_index(c))
    seg, side, n = (column(c).to_numpy() for c in ("seg", "a_port", "n"))
    row = np.repeat(np.arange(len(n)), n)
    begin = np.cumsum(n) - n
    hops = np.arange(len(row)) - begin[row]
    vid, port = np.empty(len(row), np.int64), np.empty(len(row), np.int32)
    steps = column("steps")
    known = steps.is_valid().to_numpy(zero_copy_only=False)
    for p in (0, 1):  # the port that leads to A: letters are added behind, or in front
        own = np.flatnonzero(known & (side == p))
        if not len(own):
            continue
        size = n[own] + k - 1
        at = np.cumsum(size) - size
        letters = np.empty(size.sum(), np.uint64)
        for j in range(k):
            letters[at + j] = seg[own].view(np.uint64) >> np.uint64(2 * (j if p else k - 1 - j)) & np.uint64(3)
        more = n[own] - 1
        letters[np.repeat(at + k - (np.cumsum(more) - more), more) + np.arange(more.sum())] = np.frombuffer(b"".join(steps.take(pa.array(own)).to_pylist()), np.uint8)
        codes = superkmers.doubled(letters, k, bool(p))
        to = (known & (side == p))[row]
        vid[to] = codes[np.repeat(at, n[own]) + hops[to]].view(np.int64)
        port[to] = p
    rest = pa.array(np.flatnonzero(~known))
    if len(rest):
        to = ~known[row]
        vid[to] = column("members").take(rest).flatten().to_numpy()
        port[to] = np.frombuffer(b"".join(column("ports").take(rest).to_pylist()), np.uint8)
    return row, vid, port, hops


def members(found: DataFrame, k: int, *keep: str) -> DataFrame:
    """(vid, seg, to_a, to_b, port_a, *keep) of the vertices of segments: hops to the ends, and the port that leads to A."""
    kinds = dict(found.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, vid, port, hops = _opened(batch, k)
            n = batch.column(batch.schema.get_field_index("n")).to_numpy()[row]
            for i in range(0, len(row), 1 << 16):
                part = slice(i, i + (1 << 16))
                at = pa.array(row[part])
                table = [pa.array(vid[part]), batch.column(0).take(at), pa.array(hops[part]), pa.array(n[part] - 1 - hops[part]), pa.array(port[part])]
                table += [batch.column(batch.schema.get_field_index(c)).take(at) for c in keep]
                yield pa.RecordBatch.from_arrays(table, ["vid", "seg", "to_a", "to_b", "port_a", *keep])

    slim = found.select("seg", "a_port", "n", "steps", "members", "ports", *keep)
    return slim.mapInArrow(run, ", ".join(["vid long, seg long, to_a long, to_b long, port_a int", *(f"{c} {kinds[c]}" for c in keep)]))


def links(found: DataFrame, k: int) -> DataFrame:
    """(vid, port, nbr, nbr_port): the links inside segments and out of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, vid, port, _ = _opened(batch, k)
            on = np.flatnonzero(row[1:] == row[:-1])
            a, b, leave, enter = vid[on], vid[on + 1], 1 - port[on], port[on + 1]
            for table in ([a, leave, b, enter], [b, enter, a, leave]):
                for i in range(0, len(on), 1 << 16):
                    yield pa.RecordBatch.from_arrays([pa.array(x[i : i + (1 << 16)]) for x in table], ["vid", "port", "nbr", "nbr_port"])

    inside = found.select("seg", "a_port", "n", "steps", "members", "ports").mapInArrow(run, "vid long, port int, nbr long, nbr_port int")
    return inside.unionByName(_sides(found).filter("nbr IS NOT NULL").select("vid", "port", "nbr", "nbr_port"))


def _sides(found: DataFrame) -> DataFrame:
    """(vid, port, other, other_port, n, low, nbr, nbr_port): both ends of every segment."""
    a = F.struct(F.col("seg").alias("vid"), F.col("a_port").alias("port"), F.col("b").alias("other"), F.col("b_port").alias("other_port"), F.col("a_nbr").alias("nbr"), F.col("a_nbr_port").alias("nbr_port"))
    b = F.struct(F.col("b").alias("vid"), F.col("b_port").alias("port"), F.col("seg").alias("other"), F.col("a_port").alias("other_port"), F.col("b_nbr").alias("nbr"), F.col("b_nbr_port").alias("nbr_port"))
    return found.select(F.explode(F.array(a, b)).alias("x"), "n", "low").select("x.*", "n", "low")


def pointers(found: DataFrame) -> DataFrame:
    """The pointers of doubling, of the ends of segments: a hop leads through the whole next segment to its far end."""
    sides = _sides(found)
    far = sides.select(F.col("vid").alias("nbr"), F.col("port").alias("nbr_port"), F.col("other").alias("tgt"), F.col("other_port").alias("xport"), F.col("n").alias("dist"))
    return sides.join(far, ["nbr", "nbr_port"], "left").select(
        "vid", "port", F.coalesce("tgt", "vid").alias("tgt"), F.coalesce("xport", "port").alias("xport"),
        F.coalesce("dist", F.lit(0)).cast("long").alias("dist"), "low", F.col("tgt").isNull().alias("done"),
    )


def ends(found: DataFrame, done: DataFrame, k: int) -> DataFrame:
    """(vid, end0, dist0, end1, dist1) of the vertices of segments whose pointers are done."""
    a = done.select(F.col("vid").alias("seg"), F.col("port").alias("a_port"), F.col("tgt").alias("end_a"), F.col("dist").alias("dist_a"))
    b = done.select(F.col("vid").alias("b"), F.col("port").alias("b_port"), F.col("tgt").alias("end_b"), F.col("dist").alias("dist_b"))
    whole = found.join(a, ["seg", "a_port"]).join(b, ["b", "b_port"])
    met = members(whole, k, "end_a", "dist_a", "end_b", "dist_b")
    by_a, hops_a, hops_b = F.col("port_a") == 0, F.col("to_a") + F.col("dist_a"), F.col("to_b") + F.col("dist_b")
    return met.select(
        "vid", F.when(by_a, F.col("end_a")).otherwise(F.col("end_b")).alias("end0"), F.when(by_a, hops_a).otherwise(hops_b).alias("dist0"),
        F.when(by_a, F.col("end_b")).otherwise(F.col("end_a")).alias("end1"), F.when(by_a, hops_b).otherwise(hops_a).alias("dist1"),
    )
