"""Tip removal on ambiguous k-mers, with contigs as weighted edges between them.

Requests start at vertices of type '1', carry the letters spelled so far (k for the first k-mer, one a k-mer,
len - k + 1 a contig) and are relayed through '1-1' vertices. At a junction (not counted) or a dead end (counted),
a request within ``tip_len`` deletes all it passed. A request beyond it is dropped at once: it can only grow.

``method='relay'`` moves requests by one segment a superstep: half-edges are dealt by minimizer once, runs of unambiguous
vertices become segments (see :mod:`contract`), and a request enters a segment at one end and leaves it at the other, or is
dropped there. What a phase leaves has no deleted neighbour but for junctions, and a request that passed the limit passes it
in all later phases; so only junctions that lost edges start requests again, and only their edges are made anew.
``method='jump'`` doubles weighted pointers of segments instead: a pointer leads from the entry of a segment to where its path
goes on, a hop adds a letter at least, so it ends or passes the limit within log2(tip_len) + 1 rounds, on cycles too. The two
pointers of a segment tell what lies on both its sides: they and its own letters are the request that passes it. In later
phases only pointers that ended at a junction which is unambiguous now are doubled again.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kmergraph.operators import contract, superkmers
from kmergraph.operators.superstep import SuperstepLog
from kmergraph.storage import materialize, release, scratch, sweep_shuffles

#: Requests, or deleted ids, that are broadcast at most; more are joined by an exchange.
BROADCAST_ROWS = 1 << 18


def link_contigs(half: DataFrame, contigs: DataFrame, k: int) -> DataFrame:
    """Half-edges between ambiguous k-mers, direct or through a contig: (vid, port, nbr, nbr_port, cov, via, weight).

    ``nbr`` is null where a contig leads to a dead end. ``half`` holds the edges among ambiguous k-mers.
    """
    ids = half.schema["vid"].dataType
    direct = half.select("vid", "port", "nbr", "nbr_port", "cov", F.lit(None).cast(ids).alias("via"), F.lit(0).alias("weight"))
    side = lambda a, b: contigs.filter(F.col(f"nb_{a}").isNotNull()).select(
        F.col(f"nb_{a}").alias("vid"), F.col(f"nb_{a}_port").alias("port"), F.col(f"nb_{b}").alias("nbr"),
        F.col(f"nb_{b}_port").alias("nbr_port"), "cov", F.col("contig_id").alias("via"), (F.col("len") - (k - 1)).alias("weight"),
    )
    return direct.unionByName(side("left", "right")).unionByName(side("right", "left"))


def phase(linked: DataFrame, k: int, tip_len: int, method: str = "relay", log: SuperstepLog | None = None) -> DataFrame:
    """(id): k-mers and contigs that one phase deletes from half-edges as :func:`link_contigs` makes them."""
    nodes = materialize(_nodes(linked, k, tip_len))
    entries = nodes.filter("n IS NOT NULL")
    segs, vias, _ = PHASES[method](k, tip_len, log)(entries, entries)
    ids = linked.schema["vid"].dataType
    return _members(entries, segs).unionByName(vias.select(F.col("via").cast(ids).alias("id"))).distinct()


def _columns(ids: str) -> str:
    """Rows of nodes. With ``n``: entering a segment of n vertices at (vid, port) one leaves it at (other, other_port) by the
    half-edge that follows, if ``linked``; ``dead`` tells that nothing leads to the entry. Without: a junction's half-edge."""
    return (
        f"vid {ids}, port int, other {ids}, other_port int, n int, seg {ids}, members array<{ids}>, dead boolean, linked boolean, "
        f"nbr {ids}, nbr_port int, via {ids}, weight int"
    )


_EDGE = ["vid", "port", "nbr", "nbr_port", "via", "weight"]


def segments(columns: dict[str, np.ndarray], limit: int) -> dict[str, list | np.ma.MaskedArray | np.ndarray]:
    """Columns of nodes (see :func:`_columns`) from all half-edges of some vertices; only segments of at most ``limit``
    vertices can be deleted, so only they name their members."""
    vid, port, nbr, nbr_port, via, weight = (columns[c] for c in _EDGE)
    has_nbr, has_via = ~np.ma.getmaskarray(nbr), ~np.ma.getmaskarray(via)
    near, near_port = np.ma.getdata(nbr), np.ma.getdata(nbr_port)
    ids, at = np.unique(vid, return_inverse=True)
    degrees = np.bincount(2 * at + port, minlength=2 * len(ids)).reshape(-1, 2)
    plain = (degrees.sum(1) == 1) | (degrees == 1).all(1)
    pos = np.minimum(np.searchsorted(ids, near), len(ids) - 1)
    inner = plain[at] & has_nbr & ~has_via & (ids[pos] == near) & plain[pos] & ~((vid == near) & (port == near_port))
    alone, none = ids[plain], np.zeros(plain.sum(), np.int64)
    found = contract.segments_of(
        np.append(alone, vid[inner]), np.append(none - 1, port[inner]), np.append(none, near[inner]), np.append(none, near_port[inner])
    )
    edge = np.full(2 * len(ids), -1)
    own = np.flatnonzero(plain[at])
    edge[2 * at[own] + port[own]] = own
    heads = np.flatnonzero(~np.ma.getmaskarray(found["b"]))
    a, b, n = found["vid"][heads], found["b"][heads].data, found["n"][heads].data
    a_port, b_port = found["a_port"][heads].data, found["b_port"][heads].data
    by_a, by_b = (edge[2 * np.searchsorted(ids, e) + p] for e, p in ((a, a_port), (b, b_port)))
    order = np.argsort(found["seg"], kind="stable")
    cuts = np.append(np.flatnonzero(np.append(True, np.diff(found["seg"][order]) != 0)), len(order)) if len(order) else np.zeros(1, int)
    # heads are in order of their ids, as segments are
    named = [found["vid"][order[i:j]] if j - i <= limit else None for i, j in zip(cuts[:-1], cuts[1:])]
    rest = np.flatnonzero(~plain[at])
    leaves, m, r = np.concatenate([by_b, by_a, rest]), len(a), len(rest)
    of_segment = np.repeat([False, True], [2 * m, r])  # masked for junctions
    pad = lambda x, y: np.ma.array(np.concatenate([x, y, np.zeros(r, x.dtype)]), mask=of_segment)
    linked, row = leaves >= 0, np.maximum(leaves, 0)
    out = {
        "vid": np.concatenate([a, b, vid[rest]]), "port": np.concatenate([a_port, b_port, port[rest]]), "other": pad(b, a),
        "other_port": pad(b_port, a_port), "n": pad(n, n), "seg": pad(a, a), "members": named + [None] * (m + r),
        "dead": pad(by_a < 0, by_b < 0), "linked": pad(by_b >= 0, by_a >= 0),
    }
    for name, x in (("nbr", nbr), ("nbr_port", nbr_port), ("via", via), ("weight", weight)):
        out[name] = np.ma.array(np.ma.getdata(x)[row], mask=np.ma.getmaskarray(x)[row] | ~linked)
    return out


def _nodes(linked: DataFrame, k: int, tip_len: int) -> DataFrame:
    """Segments and junctions of half-edges as :func:`link_contigs` makes them; see :func:`_columns`."""
    ids = linked.schema["vid"].dataType
    if not isinstance(ids, T.LongType):
        return _single_nodes(linked.select(*_EDGE), ids.simpleString())
    n = superkmers.BUCKETS * int(linked.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    names, kinds = ["bucket", "ports", "vid", "nbr", "via", "weight"], (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32())

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            vid, port, nbr, nbr_port, via, weight = batch.columns
            there = nbr.is_valid().to_numpy(zero_copy_only=False)
            v, w = vid.to_numpy(), nbr.fill_null(0).to_numpy()
            to = superkmers.buckets_of(v.view(np.uint64), k, n)
            # both halves of an edge inside a bucket travel as one row
            near = there & (superkmers.buckets_of(w.view(np.uint64), k, n) == to) & ~via.is_valid().to_numpy(zero_copy_only=False) & (v != w)
            ports = port.to_numpy() | nbr_port.fill_null(0).to_numpy() << 1 | near << 2
            columns = [pa.array(to, pa.int32()), pa.array(ports, pa.int32()), vid, nbr, via, weight]
            yield pa.RecordBatch.from_arrays(columns, names).filter(pa.array(~near | (v < w)))

    def masked(x: pa.Array) -> np.ma.MaskedArray:
        return np.ma.array(x.fill_null(0).to_numpy(), mask=~x.is_valid().to_numpy(zero_copy_only=False))

    schema = T._parse_datatype_string(_columns("long"))
    fields = [(f.name, {"bigint": pa.int64(), "int": pa.int32(), "boolean": pa.bool_(), "array<bigint>": pa.list_(pa.int64())}[f.dataType.simpleString()]) for f in schema.fields]

    def made(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, ports, vid, nbr, via, weight = (x.combine_chunks() for x in pa.Table.from_batches(held).columns)
        ports, vid, nbr, via, weight = ports.to_numpy(), vid.to_numpy(), masked(nbr), masked(via), weight.to_numpy()
        port, nbr_port, twin = ports & 1, np.ma.array(ports >> 1 & 1, mask=nbr.mask), ports & 4 > 0
        joined = lambda x, y: np.ma.concatenate([x, y[twin]])
        columns = {
            "vid": np.append(vid, nbr.data[twin]), "port": np.append(port, nbr_port.data[twin]), "nbr": joined(nbr, np.ma.array(vid)),
            "nbr_port": joined(nbr_port, np.ma.array(port)), "via": joined(via, via), "weight": np.append(weight, weight[twin]),
        }
        found = segments(columns, tip_len - k + 1)
        table = [pa.array(found[c], t) if c == "members" else pa.array(np.ma.getdata(found[c]), t, mask=np.ma.getmaskarray(found[c])) for c, t in fields]
        whole = pa.RecordBatch.from_arrays(table, [c for c, _ in fields])
        for i in range(0, whole.num_rows, 1 << 16):
            yield whole.slice(i, 1 << 16)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, last = [], 0, None
        for batch in batches:
            if not batch.num_rows:
                continue
            bucket = batch.column(0).to_numpy()
            if size >= contract.ROWS:
                # up to where the bucket of the last row held ends
                cut = int(np.searchsorted(bucket, last, "right"))
                held.append(batch.slice(0, cut))
                size += cut
                if cut == batch.num_rows:
                    continue
                yield from made(held)
                held, size, batch = [], 0, batch.slice(cut)
            held.append(batch)
            size, last = size + batch.num_rows, bucket[-1]
        if size:
            yield from made(held)

    slim = linked.select("vid", F.col("port").cast("int"), "nbr", F.col("nbr_port").cast("int"), F.col("via").cast("long"), F.col("weight").cast("int"))
    dealt = slim.mapInArrow(deal, "bucket int, ports int, vid long, nbr long, via long, weight int")
    return dealt.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, schema)


def _single_nodes(edges: DataFrame, ids: str) -> DataFrame:
    """Nodes of one vertex each."""
    edge = F.struct("nbr", "nbr_port", "via", "weight")
    sides = edges.groupBy("vid").agg(*[F.collect_list(F.when(F.col("port") == p, edge)).alias(f"e{p}") for p in (0, 1)])
    one = lambda p: F.size(f"e{p}") == 1
    sides = sides.withColumn("plain", (F.size("e0") + F.size("e1") == 1) | (one(0) & one(1)))

    def entry(p: int):
        return F.array(F.struct(
            F.lit(p).alias("port"), F.col("vid").alias("other"), F.lit(1 - p).alias("other_port"), F.lit(1).alias("n"), F.col("vid").alias("seg"),
            F.array("vid").alias("members"), (F.size(f"e{p}") == 0).alias("dead"), one(1 - p).alias("linked"), F.get(f"e{1 - p}", F.lit(0)).alias("edge"),
        ))

    def leaving(p: int):
        return F.transform(f"e{p}", lambda e: F.struct(
            F.lit(p).alias("port"), F.lit(None).cast(ids).alias("other"), F.lit(None).cast("int").alias("other_port"), F.lit(None).cast("int").alias("n"),
            F.lit(None).cast(ids).alias("seg"), F.lit(None).cast(f"array<{ids}>").alias("members"), F.lit(None).cast("boolean").alias("dead"),
            F.lit(None).cast("boolean").alias("linked"), e.alias("edge"),
        ))

    rows = F.when(F.col("plain"), F.concat(entry(0), entry(1))).otherwise(F.concat(leaving(0), leaving(1)))
    found = sides.select("vid", F.explode(rows).alias("x")).select("vid", "x.*").select("*", "edge.*").drop("edge")
    return found.select(*[F.col(f.name).cast(f.dataType) for f in T._parse_datatype_string(_columns(ids)).fields])


def _few(rows: DataFrame, n: int) -> DataFrame:
    return F.broadcast(rows) if n <= BROADCAST_ROWS else rows


def _relay(k: int, tip_len: int, log: SuperstepLog | None) -> Callable[[DataFrame, DataFrame], tuple[DataFrame, DataFrame, DataFrame]]:
    """A phase (see ``PHASES``) by requests from dead ends."""
    return lambda entries, fresh: _requests(entries, fresh.filter("dead"), k, tip_len, log)


def _requests(entries: DataFrame, starts: DataFrame, k: int, tip_len: int, log: SuperstepLog | None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """What requests within the limit pass, as (seg) and (via), and (vid, port, nbr, nbr_port, via): the half-edges by which
    junctions lose it. A request stands at the exit (cur, exit) of a segment, with the half-edge that it leaves by."""
    leave = [F.col("other").alias("cur"), F.col("other_port").alias("exit"), "linked", "nbr", "nbr_port", "via", "weight"]
    front = starts.select(F.col("vid").alias("origin"), F.col("port").alias("side"), (F.col("n") + k - 1).alias("length"), "seg", *leave)
    front = materialize(front.filter(F.col("length") <= tip_len))
    who = ["origin", "side"]
    passed = [front.select(*who, "seg")]
    done, crossed, met = [front.filter("NOT linked").select(*who)], [], []
    front = front.filter("linked").drop("seg", "linked")
    n = front.count()
    while n:
        inside = entries.select(F.col("vid").alias("nbr"), F.col("port").alias("nbr_port"), "n", "seg", F.struct(*leave).alias("next"))
        asked = _few(front.select(*who, "nbr", "nbr_port", (F.col("length") + F.col("weight")).alias("length")), n)
        hop = materialize(asked.join(inside, ["nbr", "nbr_port"]).select(*who, "seg", (F.col("length") + F.col("n")).alias("length"), "next"))
        # what enters no segment has come to a junction, or to the dead end of a contig
        ended = front.join(hop.select(*who), who, "left_anti").filter(F.col("length") + F.col("weight") <= tip_len)
        alive = hop.filter(F.col("length") <= tip_len)
        passed.append(alive.select(*who, "seg"))
        crossed.append(front.join(alive.select(*who).unionByName(ended.select(*who)), who, "left_semi").filter("via IS NOT NULL").select(*who, "via"))
        done += [alive.filter("NOT next.linked").select(*who), ended.select(*who)]
        met.append(ended.filter("nbr IS NOT NULL").select(F.col("nbr").alias("vid"), F.col("nbr_port").alias("port"), F.col("cur").alias("nbr"), F.col("exit").alias("nbr_port"), "via"))
        front = alive.select(*who, "length", "next.*").filter("linked").drop("linked")
        if log is not None:
            log.add(n, n, 1)
        n = front.count()
    whole = materialize(reduce(DataFrame.unionByName, done).distinct())
    of = lambda parts, c: reduce(DataFrame.unionByName, parts).join(whole, who, "left_semi").select(c).distinct()
    segs = materialize(of(passed, "seg"))
    vias = materialize(of(crossed, "via") if crossed else starts.select("via").limit(0))
    lost = materialize(reduce(DataFrame.unionByName, met) if met else starts.select("vid", "port", "nbr", "nbr_port", "via").limit(0))
    return segs, vias, lost


def _members(entries: DataFrame, segs: DataFrame) -> DataFrame:
    """(id) of the vertices of segments."""
    return _few(segs, segs.count()).join(entries.filter("members IS NOT NULL").select("seg", "members"), "seg").select(F.explode("members").alias("id"))


def _jump(k: int, tip_len: int, log: SuperstepLog | None) -> Callable[[DataFrame, DataFrame], tuple[DataFrame, DataFrame, DataFrame]]:
    """A phase (see ``PHASES``) by doubled pointers; those that ended within the limit are kept for the next."""
    limit, firsts, known = tip_len - k + 1, [], []
    pointer = ["vid", "port", "seg", "n", "tgt", "xport", "length", "done", "at_end"]

    def run(entries: DataFrame, fresh: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
        # entering a segment at (vid, port), after ``length`` letters one would enter the next at (tgt, xport)
        keys = lambda df: df.select(F.col("vid").alias("tgt"), F.col("port").alias("xport"), F.lit(True).alias("goes_on"))
        steps = fresh.withColumn("length", F.col("n") + F.when(F.col("linked"), F.col("weight")).otherwise(0)).filter(F.col("length") <= limit)
        steps = steps.select(
            "vid", "port", "seg", "n", F.col("other").alias("cur"), F.col("other_port").alias("exit"), F.col("nbr").alias("tgt"),
            F.col("nbr_port").alias("xport"), "via", "length", (~F.col("linked")).alias("at_end"),
        )
        first = materialize(steps.join(keys(entries), ["tgt", "xport"], "left").withColumn("done", F.col("goes_on").isNull()).drop("goes_on"))
        firsts.append(first)
        finished, active = [first.select(pointer).filter("done")], first.select(pointer).filter("NOT done")
        if known:
            # what ended at a junction that is a segment now goes on
            again = known.pop().join(_few(keys(fresh), fresh.count()), ["tgt", "xport"], "left")
            again = materialize(again.withColumn("done", F.col("goes_on").isNull()).select(pointer))
            finished, active = [*finished, again.filter("done")], active.unionByName(again.filter("NOT done"))
        left = active.count()
        while left:
            target = reduce(DataFrame.unionByName, finished, active).select(
                F.col("vid").alias("tgt"), F.col("port").alias("xport"), F.col("tgt").alias("t2"), F.col("xport").alias("x2"),
                F.col("length").alias("l2"), F.col("done").alias("d2"), F.col("at_end").alias("e2"),
            )
            # a target that passed the limit is gone, and so is every pointer to it
            moved = active.join(target, ["tgt", "xport"]).select(
                "vid", "port", "seg", "n", F.col("t2").alias("tgt"), F.col("x2").alias("xport"), (F.col("length") + F.col("l2")).alias("length"),
                F.col("d2").alias("done"), F.col("e2").alias("at_end"),
            )
            moved = materialize(moved.filter(F.col("length") <= limit))
            finished, active = [*finished, moved.filter("done")], moved.filter("NOT done")
            if log is not None:
                log.add(left, left, 1)
            left = active.count()
        ended = reduce(DataFrame.unionByName, finished)
        sides = ended.groupBy("seg").agg(
            F.count(F.lit(1)).alias("sides"), (F.sum("length") - F.max("n")).alias("length"), F.bool_or("at_end").alias("at_end")
        )
        segs = materialize(sides.filter(F.col("length") <= limit).filter("sides = 2 AND at_end").select("seg"))
        n = segs.count()
        known.append(materialize(ended.join(_few(segs, n), "seg", "left_anti")))
        passed = reduce(DataFrame.unionByName, firsts).join(_few(segs, n), "seg", "left_semi")
        vias = materialize(passed.filter("via IS NOT NULL").select("via").distinct())
        lost = passed.filter("done AND tgt IS NOT NULL")
        lost = lost.select(F.col("tgt").alias("vid"), F.col("xport").alias("port"), F.col("cur").alias("nbr"), F.col("exit").alias("nbr_port"), "via")
        return segs, vias, materialize(lost)

    return run


#: Makers of functions that run phases: from all entries, and those that are new since the last phase, to what is deleted, as
#: (seg) and (via), and the half-edges (vid, port, nbr, nbr_port, via) that junctions lose.
PHASES = {"relay": _relay, "jump": _jump}


def _phases(linked: DataFrame, k: int, tip_len: int, log: SuperstepLog | None, method: str) -> tuple[DataFrame, int]:
    """(id) of what phases delete until none deletes anything, and their number."""
    spark, ids, phases = linked.sparkSession, linked.schema["vid"].dataType.simpleString(), 0
    # what made the half-edges is given back before they are dealt, and then what dealt them
    sweep_shuffles(spark)
    nodes = materialize(_nodes(linked, k, tip_len))
    sweep_shuffles(spark)
    entries, junctions = nodes.filter("n IS NOT NULL"), materialize(nodes.filter("n IS NULL").select(*_EDGE))
    same = [F.col(c).eqNullSafe(F.col(f"lost_{c}")) for c in ("vid", "port", "nbr", "nbr_port", "via")]
    run, every, fresh, gone = PHASES[method](k, tip_len, log), entries, entries, []
    while True:
        segs, vias, lost = run(every, fresh)
        if segs.isEmpty() and vias.isEmpty():
            break
        phases += 1
        gone.append(materialize(_members(every, segs).unionByName(vias.select(F.col("via").alias("id")))))
        # a junction that is unambiguous now is a segment of its own
        kept = junctions.join(segs.select(F.col("seg").alias("vid")), "vid", "left_anti")
        junctions = materialize(kept.join(lost.select(*[F.col(c).alias(f"lost_{c}") for c in lost.columns]), reduce(lambda x, y: x & y, same), "left_anti"))
        freed = materialize(_single_nodes(junctions, ids).filter("n IS NOT NULL"))
        every = entries.unionByName(freed)
        fresh = freed.join(lost.select("vid").distinct(), "vid", "left_semi")
    out = reduce(DataFrame.unionByName, gone).distinct() if gone else linked.select(F.col("vid").alias("id")).limit(0)
    return out, phases


def without(half: DataFrame, contigs: DataFrame, gone: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Half-edges and contigs after ids are deleted: contigs lose the sides that led to deleted k-mers."""
    g = gone.select(F.col("id").alias("vid"))
    half = half.join(g, "vid", "left_anti").join(g.withColumnRenamed("vid", "nbr"), "nbr", "left_anti")
    kept = contigs.join(gone.select(F.col("id").alias("contig_id")), "contig_id", "left_anti")
    for a in ("left", "right"):
        lost = gone.select(F.col("id").alias(f"nb_{a}"), F.lit(True).alias("lost"))
        kept = kept.join(lost, f"nb_{a}", "left")
        kept = kept.withColumn(f"nb_{a}_port", F.when(F.col("lost").isNull(), F.col(f"nb_{a}_port")))
        kept = kept.withColumn(f"nb_{a}", F.when(F.col("lost").isNull(), F.col(f"nb_{a}"))).drop("lost")
    return half, kept.select(*contigs.columns)


def remove(half: DataFrame, contigs: DataFrame, k: int, tip_len: int, log: SuperstepLog | None = None, method: str = "relay") -> tuple[DataFrame, DataFrame, int, int]:
    """Run phases until none deletes anything: (half, contigs, phases, nodes deleted)."""
    with scratch(half.sparkSession) as keep:
        gone, phases = _phases(link_contigs(half, contigs, k), k, tip_len, log, method)
        gone = keep(materialize(gone))
    n = gone.count()
    if n:
        half, contigs = (materialize(x) for x in without(half, contigs, _few(gone, n)))
    release(gone)
    return half, contigs, phases, n
