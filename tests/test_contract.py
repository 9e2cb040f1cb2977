import random

import numpy as np
import pytest

from kmergraph.operators import contract, graph_build, labels, merge
from kmergraph.operators.superstep import SuperstepLog
from tests.test_assembly import random_reads


def circle(rng, n, width):
    s = "".join(rng.choice("ACGT") for _ in range(n))
    return s + s[:width]


def graph(spark, strands):
    rng = random.Random(7)
    seqs = [*random_reads(3), *(circle(rng, n, 15) for n in (16, 40, 300)), "A" * 30, "ACGT" * 9, "".join(rng.choice("ACGT") for _ in range(900))]
    return graph_build.build(spark.createDataFrame([(s,) for s in seqs], "seq string"), 15, 0, strands)


@pytest.mark.parametrize("strands", ["single", "double"])
@pytest.mark.parametrize("cycles", ["doubling", "components"])
def test_contracted_labels_are_those_of_vertices(spark, strands, cycles):
    half = graph(spark, strands)
    plain, short = SuperstepLog(), SuperstepLog()
    want = labels.label(half, strands=strands, cycles=cycles, log=plain)
    got = labels.label(half, strands=strands, cycles=cycles, log=short, k=15)
    rows = sorted(got.collect())
    assert rows == sorted(want.collect()) and any(r.is_cycle for r in rows)
    # fewer pointers are doubled
    assert 3 * sum(r[3] for r in short.rows) < sum(r[3] for r in plain.rows)


def test_contigs_are_made_of_contracted_paths(spark):
    half = graph(spark, "double")
    own = labels.label(half, strands="double")
    got = merge.contigs(half, 15, strands="double").select("seq", "cov").collect()
    assert sorted(got) == sorted(merge.contigs(half, 15, labels=own, strands="double").select("seq", "cov").collect())


def test_segments_join_to_paths_and_cycles():
    # a path 0-1-..-9 in vertex order, a cycle 20..24, one vertex linked to itself, one alone; all in one group or dealt to three
    def links(ids, closed):
        pairs = list(zip(ids, ids[1:])) + ([(ids[-1], ids[0])] if closed else [])
        return [r for a, b in pairs for r in ((a, 1, b, 0), (b, 0, a, 1))]

    rows = links(list(range(10)), False) + links([22, 20, 24, 21, 23], True) + links([30], True)
    rows += [(v, -1, 0, 0) for v in {*range(10), *range(20, 25), 30, 40}]
    for groups in (1, 3):
        segments = {}
        for g in range(groups):
            table = np.array([r for r in rows if r[0] % groups == g])
            found = contract.segments_of(*table.T)
            for v, s in zip(found["vid"].tolist(), found["seg"].tolist()):
                segments.setdefault(s, []).append(v)
            heads = np.flatnonzero(~np.ma.getmaskarray(found["b"]))
            assert sorted(found["vid"][heads].tolist()) == sorted(set(found["seg"].tolist()))
            for i in heads:
                assert found["n"][i] == (found["seg"] == found["vid"][i]).sum() and found["low"][i] == min(segments[found["vid"][i]])
        if groups == 1:
            assert sorted(map(sorted, segments.values())) == [list(range(10)), list(range(20, 25)), [30], [40]]


def test_edges_inside_a_bucket_travel_once_as_codes():
    # one strand: a path of 200 k-mers, all links both ways, and a vertex without any
    rng, k = random.Random(2), 15
    letters = np.array([rng.randrange(4) for _ in range(200 + k - 1)], np.uint64)
    ids = contract.superkmers.doubled(letters, k).view(np.int64)
    rows = [(a, 1, b, 0) for a, b in zip(ids, ids[1:])] + [(b, 0, a, 1) for a, b in zip(ids, ids[1:])] + [(7, -1, 0, 0)]
    columns = [np.array(c, t) for c, t in zip(zip(*rows), (np.int64, np.int32, np.int64, np.int32))]
    sent = list(contract._packed(columns, k, 1))
    assert sum(len(body) for *_, body in sent) == 8 * 199 + 17
    got = contract._unpacked([(kind, body) for _, kind, body in sent], k)
    assert sorted(zip(*(c.tolist() for c in got))) == sorted(tuple(map(int, r)) for r in rows)
    found, members = contract._of_half_edges(*got, k)
    # members are letters
    assert len(found["seg"]) == 2 and sorted(len(x.as_py()) for x in members["steps"]) == [0, 199]
    assert not any(len(x) for x in members["members"].to_pylist())


def test_unfinished_pointers_are_given_back(spark, tmp_path):
    import os

    from kmergraph import storage

    n = 300
    rows = [(i, p, i + (1 if p else -1), 1 - p) for i in range(n) for p in (0, 1) if 0 <= i + (1 if p else -1) < n]
    edges = spark.createDataFrame(rows, "vid long, port int, nbr long, nbr_port int")
    before = set(storage._roots)
    state, left = labels._resolve(labels._pointers(spark.range(n).withColumnRenamed("id", "vid"), edges), None)
    kept = sum(f.endswith(".parquet") for path in set(storage._roots) - before for folder, _, files in os.walk(path.split("://")[-1]) if "done=false" in folder for f in files)
    assert not left and state.count() == 2 * n and not kept


def test_assembly_of_contracted_paths(spark, monkeypatch):
    from kmergraph.plans import assemble

    rng = random.Random(3)
    seqs = [*random_reads(5, errors=12), circle(rng, 60, 15)]
    reads = spark.createDataFrame([(s,) for s in seqs], "seq string")
    given, own = [], assemble.label
    monkeypatch.setattr(assemble, "label", lambda *a, k=None, **o: given.append(k) or own(*a, k=k, **o))
    got = sorted(r.seq for r in assemble.assemble(reads, 15, 0, 30, 3, 2).contigs.collect())
    monkeypatch.setattr(assemble, "label", lambda *a, k=None, **o: own(*a, **o))
    assert got and got == sorted(r.seq for r in assemble.assemble(reads, 15, 0, 30, 3, 2).contigs.collect())
    assert given == [15, 15]


def test_first_merge_copies_no_half_edges(spark, monkeypatch):
    from kmergraph import storage
    from kmergraph.plans import assemble

    half, seen, own = storage.materialize(graph(spark, "single")), [], assemble.materialize
    monkeypatch.setattr(assemble, "materialize", lambda df: seen.append(df) or own(df))
    assert assemble.merge_step(30)(assemble.Graph(15, half)).contigs.count()
    assert not any(df is half for df in seen)
