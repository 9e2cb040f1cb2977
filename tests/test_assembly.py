import random

import pytest
from pyspark.sql import functions as F

from kmergraph.functions import codec
from kmergraph.operators import baselines, bubbles, graph_build, labels, list_rank, merge, superstep, tips, vertex_types
from kmergraph.operators.components import components
from kmergraph.plans.assemble import assemble

TOY = "ATTG TTGCAA CAAGT TGCAAGT TGCTAGT TTGA".split()


def reads_of(spark, seqs):
    return spark.createDataFrame([(s,) for s in seqs], "seq string")


def random_reads(seed, n=60, length=400, size=40, errors=8):
    rng = random.Random(seed)
    genome = "".join(rng.choice("ACGT") for _ in range(length))
    genome = genome[:200] + genome[50:75] + genome[200:]
    out = []
    for i in range(n):
        at = rng.randrange(len(genome) - size)
        r = list(genome[at : at + size])
        if i < errors:
            p = rng.randrange(size)
            r[p] = rng.choice([b for b in "ACGT" if b != r[p]])
        out.append("".join(r))
    return out


def test_codec_round_trips(spark):
    rng = random.Random(1)
    seqs = ["".join(rng.choice("ACGT") for _ in range(n)) for n in (5, 31, 32, 45, 62)] + ["T" * 32, "A" * 31]
    for s in seqs:
        df = reads_of(spark, [s])
        n = len(s)
        if n <= 32:
            assert df.select(codec.unpack(codec.pack("seq", n), n)).first()[0] == s
        else:
            assert df.select(codec.unpack_wide(codec.pack_wide("seq", n), n)).first()[0] == s
        assert df.select(codec.revcomp(codec.revcomp("seq"))).first()[0] == s
        assert df.select(codec.unpack_long_seq(codec.pack_long_seq("seq"), F.length("seq"))).first()[0] == s
    assert reads_of(spark, ["T" * 32]).select(codec.pack("seq", 32)).first()[0] == -1
    flags = reads_of(spark, ["ACGT"]).select(codec.pack("seq", 4).alias("c"))
    assert flags.select(codec.is_dead_end(codec.mark_dead_end("c")), codec.is_dead_end("c"), codec.is_contig(codec.contig_id_min("c"))).first() == (True, False, True)


@pytest.mark.parametrize("strands", ["single", "double"])
def test_counting_variants_agree(spark, strands):
    reads = reads_of(spark, [*random_reads(3), "AC", "", "ACGT"])
    want = graph_build.count_kp1(reads, 15, strands, counting="combine")
    for counting in ("vector", "none", "minimizer"):
        got = graph_build.count_kp1(reads, 15, strands, counting=counting)
        assert sorted(got.collect()) == sorted(want.collect())


def test_window_codes_match_text():
    seqs = [b"ACGTNACGTACG", b"", b"TTTTT"]
    codes = graph_build.window_codes(seqs, 4).tolist()
    text = [s[i : i + 4] for s in seqs for i in range(len(s) - 3) if b"N" not in s[i : i + 4]]
    assert codes == [int("".join(str(b"ACGT".index(c)) for c in w), 4) for w in text]


def test_two_strands_do_not_depend_on_the_reads_strand(spark):
    seqs = random_reads(5)
    flipped = [baselines._rc(s) if i % 2 else s for i, s in enumerate(seqs)]
    a, b = (sorted(r.seq for r in assemble(reads_of(spark, s), 15, 1, strands="double", rounds=1).contigs.collect()) for s in (seqs, flipped))
    assert a == b and a


def test_even_k_is_refused_on_two_strands(spark):
    with pytest.raises(ValueError):
        graph_build.build(reads_of(spark, TOY), 2, strands="double")


def test_worked_example(spark):
    g = assemble(reads_of(spark, TOY), 2, theta=0, tip_len=2, max_edit=1, rounds=2)
    assert [r.seq for r in g.contigs.collect()] == ["ATTGCAAG"]
    g = assemble(reads_of(spark, TOY[:3]), 2, theta=0, tip_len=2, max_edit=1, rounds=1)
    row = g.contigs.first()
    assert (row.seq, row.cov, row.nb_left, row.nb_right) == ("ATTGCAAGT", 1, None, None)


@pytest.mark.parametrize("seed", [1, 2])
def test_assembly_equals_the_sequential_one(spark, seed):
    seqs = random_reads(seed)
    g = assemble(reads_of(spark, seqs), 15, 0, 20, 3, rounds=2)
    want = baselines.SequentialAssembler(seqs, 15, 0, 20, 3)
    assert sorted(r.seq for r in g.contigs.collect()) == want.run(2)
    assert [r["dropped"] for r in g.report] == [r["dropped"] for r in want.report]


def hand_edges(spark, pairs):
    """Half-edges of a plain directed graph over integer ids."""
    rows = [(a, 1, b, 0, 1) for a, b in pairs] + [(b, 0, a, 1, 1) for a, b in pairs]
    return spark.createDataFrame(rows, "vid long, port int, nbr long, nbr_port int, cov long")


@pytest.mark.parametrize("cycles", ["doubling", "components"])
def test_long_path_and_cycle(spark, cycles):
    n = 1000
    pairs = [(i, i + 1) for i in range(n - 1)] + [(2000 + i, 2000 + (i + 1) % 5) for i in range(5)] + [(3000, 3000)]
    log = superstep.SuperstepLog("label")
    found = {r.vid: r for r in labels.label(hand_edges(spark, pairs), cycles=cycles, log=log).collect()}
    assert len(found) == n + 6
    assert all(found[i].rank == i and found[i].end_a == 0 and found[i].end_b == n - 1 and not found[i].is_cycle for i in range(n))
    assert all(found[2000 + i].is_cycle and found[2000 + i].label == 2000 for i in range(5))
    assert sorted(found[2000 + i].rank for i in range(5)) == list(range(5))
    assert found[3000].is_cycle and found[3000].rank == 0
    active = [r[2] for r in log.rows[:10]]
    assert active == sorted(active, reverse=True) and log.supersteps <= 2 * 12 + 10


def test_linear_walk_agrees(spark):
    pairs = [(i, i + 1) for i in range(12)] + [(20, 21), (21, 22), (21, 23)]
    half = hand_edges(spark, pairs)
    walked = {(r.vid, r.end_a, r.rank) for r in labels.linear_walk(half).collect()}
    jumped = {(r.vid, r.end_a, r.rank) for r in labels.label(half).collect()}
    assert walked == jumped


def test_types_and_ends(spark):
    half = hand_edges(spark, [(1, 2), (2, 3), (2, 4), (5, 6)])
    types = {r.vid: r.vtype for r in vertex_types.classify(half).collect()}
    assert types == {1: "1", 2: "m-n", 3: "1", 4: "1", 5: "1", 6: "1"}
    assert {(r.vid, r.is_dead_end) for r in labels.contig_ends(half).collect()} == {(v, True) for v in (1, 3, 4, 5, 6)}


def test_bubbles_greedy_equals_pairs(spark):
    rows = [(i, s, len(s), c, 7, 9) for i, (s, c) in enumerate([("ACGTAC", 9), ("ACGTAA", 3), ("ACGGAA", 2), ("TTTTTT", 1), ("TTTTTA", 1)])]
    contigs = spark.createDataFrame(rows, "contig_id long, seq string, len int, cov long, nb_left long, nb_right long")
    a, b = (sorted(r[0] for r in bubbles.pruned(contigs, 1, method=m).collect()) for m in ("greedy", "pairs"))
    assert a == b == [1, 3]  # ties by sequence: TTTTTA stays, TTTTTT goes; ACGGAA is near the pruned one only


def test_tip_relay(spark):
    # 1-2-3 hangs on the junction 4 of a long path 10..14-4-20..24
    pairs = [(1, 2), (2, 3), (3, 4)] + [(10 + i, 11 + i) for i in range(9)] + [(19, 4), (4, 30)] + [(30 + i, 31 + i) for i in range(9)]
    half = hand_edges(spark, pairs)
    none = spark.createDataFrame([], "contig_id long, seq string, len int, cov long, nb_left long, nb_left_port int, nb_right long, nb_right_port int")
    left, _, phases, deleted = tips.remove(half, none, 3, 6)
    ids = {r.vid for r in left.collect()}
    assert deleted == 3 and phases == 1 and not ids & {1, 2, 3} and 4 in ids


@pytest.mark.parametrize("seed", range(4))
def test_tip_jump_equals_relay(spark, seed):
    """Random graphs with direct edges, contigs between k-mers, dangling contigs and cycles."""
    rng = random.Random(seed)
    rows = []
    for i in range(70):
        a, b, via, w = rng.randrange(60), rng.randrange(60), 1000 + i, rng.randint(1, 4)
        kind = rng.choice(["edge", "edge", "contig", "dangling"])
        pa, pb = (1, 0) if seed % 2 else (rng.randint(0, 1), rng.randint(0, 1))
        if kind == "dangling":
            rows.append((a, pa, None, None, 1, via, w))
        elif a != b:
            via, w = (None, 0) if kind == "edge" else (via, w)
            rows += [(a, pa, b, pb, 1, via, w), (b, pb, a, pa, 1, via, w)]
    linked = spark.createDataFrame(rows, "vid long, port int, nbr long, nbr_port int, cov long, via long, weight int")
    log = superstep.SuperstepLog()
    relay, jump = (sorted(r.id for r in tips.phase(linked, 3, 14, m, log if m == "jump" else None).collect()) for m in ("relay", "jump"))
    assert relay == jump and len(relay) > 5
    assert len(log.rows) <= 5


def test_walk_baselines_agree(spark):
    half = graph_build.build(reads_of(spark, ["ACGTTGCAACTGA", "ACGTTGCATTTCC"] * 2), 5, 1)
    doubled = {(r.vid, r.end_a, r["rank"]) for r in labels.label(half).filter("NOT is_cycle").collect()}
    for walk in (labels.linear_walk, labels.recursive_walk):
        assert {tuple(r) for r in walk(half).select("vid", "end_a", "rank").collect()} == doubled


def test_list_rank_and_cycle_error(spark):
    rows = [(i, i + 1 if i < 40 else None) for i in range(41)] + [(100, None)]
    df = spark.createDataFrame(rows, "id long, next long")
    got = {(r.id, r.head, r["rank"]) for r in list_rank.rank(df).collect()}
    assert got == {(i, 0, i) for i in range(41)} | {(100, 100, 0)}
    with pytest.raises(ValueError):
        list_rank.rank(spark.createDataFrame([(1, 2), (2, 1)], "id long, next long"))


@pytest.mark.parametrize("method", ["star", "doubling", "hashmin"])
def test_components(spark, method):
    rng = random.Random(4)
    pairs = [(rng.randrange(60), rng.randrange(60)) for _ in range(40)] + [(100 + i, 101 + i) for i in range(9)]
    df = spark.createDataFrame(pairs, "src long, dst long")
    parent = {x: x for p in pairs for x in p}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in pairs:
        ra, rb = root(a), root(b)
        parent[max(ra, rb)] = min(ra, rb)
    assert {r.id: r.component for r in components(df, method).collect()} == {x: root(x) for x in parent}


@pytest.mark.parametrize("method", ["", "_doubling", "_hashmin"])
def test_components_of_all_orders(spark, tmp_path, method):
    from kmergraph.plans import workloads

    rng = random.Random(6)
    orders = [(i, i % 7 if i < 150 else i) for i in range(200)]
    lines = [(i, 1 if i < 150 and rng.random() < 0.5 else rng.randrange(40) + 100 * (i >= 150)) for i in range(200) for _ in range(3)]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    near, customer = {}, dict(orders)
    for order, part in lines:
        a, b = f"c{customer[order]}", f"p{part}"
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    want = {}
    for start in sorted(near):
        todo = [] if start in want else [start]
        while todo:
            x = todo.pop()
            if x not in want:
                want[x] = start
                todo += near[x]
    got = workloads.queries()[f"cc_orders_whole{method}"](spark, str(tmp_path)).collect()
    assert {r.id: r.component for r in got} == want and len(got) == len(want)


def test_theta_join_reads_whole_texts(spark, tmp_path):
    from kmergraph.plans import workloads

    texts = ["same start " * 5 + "abc" * 60, "same start " * 5 + "xyz" * 60, "other words " * 5 + "abc" * 60]
    spark.createDataFrame(list(enumerate(texts)), "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = workloads.queries()["join_theta_whole_texts"](spark, str(tmp_path)).collect()
    assert [(r.a, r.b) for r in got] == [(0, 2)]


def test_superstep_program_finds_minimum(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(6)] + [(i + 1, i) for i in range(6)], "src long, dst long")
    vertices = spark.range(7)
    program = superstep.VertexProgram(
        init=lambda v: v.select("id", F.col("id").alias("low"), F.lit(True).alias("active")),
        send=lambda s, e: s.join(e.withColumnRenamed("src", "id"), "id").select("dst", F.col("low").alias("payload")),
        combine=F.min,
        update={"low": F.least("low", "msg"), "active": F.coalesce(F.col("msg") < F.col("low"), F.lit(False))},
    )
    state, log = superstep.run(vertices, edges, program, job="min")
    assert {r.low for r in state.collect()} == {0}
    assert log.supersteps == 7 and superstep.check_overall_linear(log, 7, 12, 10)["linear_messages"]


def test_empty_reads(spark):
    g = assemble(reads_of(spark, ["AC"]), 5, 0)
    assert g.contigs.count() == 0


def test_greedy_overlap():
    assert baselines.greedy_overlap(["ATTGC", "TGCAA", "CAAGT"], 3) == ["ATTGCAAGT"]


def test_timed_counts_rows(spark):
    from kmergraph.operators.measures import timed

    assert timed(lambda: spark.range(50))[1] == 50


def test_fastq_with_odd_qualities(spark, tmp_path):
    from kmergraph.sources import files

    (tmp_path / "a.fq").write_text("@r1\nACGT\n+\n@III\n@r2\nacgg\n+r2\n+III\n@r3\nTTTT\n+\n@@@@\n")
    got = sorted(map(tuple, files.read_fastq(spark, f"file://{tmp_path}").collect()))
    assert got == [("r1", "ACGT", "@III"), ("r2", "ACGG", "+III"), ("r3", "TTTT", "@@@@")]
    # splits of a few bytes, so that records are cut
    spark.conf.set("spark.sql.files.maxPartitionBytes", "16b")
    try:
        assert sorted(map(tuple, files.read_fastq(spark, f"file://{tmp_path}").collect())) == got
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")


def test_log_measures_the_busiest_vertex(spark):
    from kmergraph.operators import list_rank
    from kmergraph.operators.superstep import SuperstepLog

    log = SuperstepLog(measures=True)
    lists = spark.createDataFrame([(i, i + 1 if i < 63 else None) for i in range(64)], "id long, next long")
    list_rank.rank(lists, log=log)
    assert log.supersteps <= 7 and max(r[4] for r in log.rows) >= 1
