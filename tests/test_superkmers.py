import random

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from kmergraph import storage
from kmergraph.operators import graph_build, merge, superkmers, tips
from kmergraph.operators.superstep import SuperstepLog
from kmergraph.plans import workloads
from kmergraph.plans.assemble import assemble
from kmergraph.sources import derived
from tests.test_assembly import random_reads

WORDS = "alpha beta gamma delta epsilon zeta theta lambda omega kappa sigma quite longer words here".split()
FOLD = str.maketrans(derived._AZ, derived._CYCLE)


def folded(text):
    return "".join(c for c in (text or "").lower() if "a" <= c <= "z").translate(FOLD)


def cut(texts, width):
    return [s[i : i + width] for s in map(folded, texts) for i in range(len(s) - width + 1)]


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def physical(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def texts(spark, tmp_path_factory):
    """Tables of texts: empty and null ones, copies, several labels and no label a document."""
    rng, d = random.Random(5), str(tmp_path_factory.mktemp("texts"))
    text = [" ".join(rng.choices(WORDS, k=rng.randrange(1, 30))) for _ in range(60)] + ["", None, "Ab1-c", "a" * 400]
    text += text[:5] * 2
    docs = [(i, t, ("en", "fr", "de", None)[i % 4], "s") for i, t in enumerate(text)]
    labels = [(i, i % 2, i % 3 % 2) for i in range(0, 70, 2)] + [(4, 1, 1), (4, 1, 1), (6, None, 0), (999, 1, 0)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    benchmark = [text[3], "other " + text[7], None, "zz yy xx ww vv uu tt"]
    spark.createDataFrame(list(enumerate(benchmark)), "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    talk = [(i, 0, "user", t) for i, t in enumerate(text[5:30])]
    spark.createDataFrame(talk, "conv_id long, turn int, role string, text string").write.parquet(f"{d}/conversations.parquet")
    return d, docs, labels, benchmark, [t for *_, t in talk]


@pytest.mark.parametrize("name", ["intersect", "except"])
def test_sets_broadcast_no_side(spark, texts, name):
    d, _, _, benchmark, talk = texts
    found = workloads.queries()[f"set_{name}"](spark, d)
    a, b = set(cut(benchmark, 10)), set(cut(talk, 10))
    assert sorted(r[0] for r in found.collect()) == sorted(a & b if name == "intersect" else a - b)
    assert "Broadcast" not in physical(found) and "Join" not in physical(found)


@pytest.mark.parametrize("name", ["intersect", "except"])
def test_sets_go_through_their_operator(spark, texts, name):
    found = workloads.queries()[f"set_{name}"](spark, texts[0])
    assert name.capitalize() in found._jdf.queryExecution().analyzed().toString()


def test_letters_at_once_are_bounded():
    rng = random.Random(6)
    reads = ["".join(rng.choices("ACGT", k=n)) for n in (3 * superkmers.CHUNK + 5, 40, 3, superkmers.CHUNK // 2, 100)] * 2 + [None, ""]
    batch = pa.RecordBatch.from_arrays([pa.array(reads), pa.array(["x", None] * 6)], ["seq", "tag"])
    parts = list(superkmers.chunks(iter([batch]), 32))
    assert max(sum(map(len, p)) for _, p in parts) <= 2 * superkmers.CHUNK + 31
    assert sum(len(s) - 31 for _, p in parts for s in p) == sum(max(0, len(s or "") - 31) for s in reads)


def test_buckets_of_codes_and_letters_agree():
    rng = random.Random(7)
    for width in (4, 12, 16, 22, 32):
        letters, good = superkmers._letters(["".join(rng.choices("ACGT", k=300)).encode()], width)
        at = superkmers.buckets_at(letters, width, 97)[: len(good)][good]
        for strands in ("single", "double"):
            codes = superkmers.codes_at(letters, width, strands)[good]
            assert (superkmers.buckets_of(codes, width, 97) == at).all()


@pytest.mark.parametrize("combine", [True, False])
@pytest.mark.parametrize("strands", ["single", "double"])
def test_counts_of_repeated_and_odd_reads(spark, strands, combine):
    rng = random.Random(8)
    seqs = ["".join(rng.choices("ACGT", k=90))] * 200 + ["A" * 70000, "ACGTN" + "ACG" * 30, None, ""]
    reads = spark.createDataFrame([(s,) for s in seqs], "seq string").repartition(3)
    want = graph_build.count_kp1(graph_build.clean(reads), 21, strands, counting="combine")
    got = superkmers.counts(reads, 22, strands, combine=combine)
    assert sorted(got.collect()) == sorted(want.collect())
    assert sorted(superkmers.counts(reads, 22, strands, 150, combine).collect()) == sorted(want.filter("cov > 150").collect())


@pytest.mark.parametrize("name", ["agg_distinct", "agg_approx_distinct"])
def test_distinct_windows_of_a_language(spark, texts, name):
    d, docs, *_ = texts
    found = workloads.queries()[name](spark, d)
    got = dict(found.collect())
    want = {x: len(set(cut([t for _, t, y, _ in docs if x == y], 12))) for x in ("en", "fr", "de", None)}
    assert got.keys() == want.keys()
    assert all(got[x] == want[x] if name == "agg_distinct" else abs(got[x] - want[x]) <= 0.1 * want[x] for x in want)
    assert "Generate" not in plan(found)


def test_outer_join_of_languages(spark, texts):
    d, docs, *_ = texts
    found = workloads.queries()["join_full_outer"](spark, d)
    a, b = (cut([t for _, t, y, _ in docs if x == y], 12) for x in ("en", "fr"))
    assert sorted(found.collect()) == sorted((w, a.count(w), b.count(w)) for w in {*a, *b})
    assert "Generate" not in plan(found)


def test_benchmark_overlap_has_both(spark, texts):
    d, docs, _, benchmark, _ = texts
    found = workloads.queries()["benchmark_overlap"](spark, d)
    assert sorted(r[0] for r in found.collect()) == sorted({*cut(benchmark, 25)} & {*cut([t for _, t, *_ in docs], 25)})
    assert "Generate" not in plan(found)


def test_novelty_by_all_labels(spark, texts):
    d, docs, labels, *_ = texts
    found = workloads.queries()["label_novelty"](spark, d)
    every = cut([t for _, t, *_ in docs], 16)
    times = {w: every.count(w) for w in set(every)}
    want = {}
    for doc, quality, toxic in labels:
        for w in cut([t for i, t, *_ in docs if i == doc], 16):
            n, rare = want.get((quality, toxic), (0, 0))
            want[quality, toxic] = (n + 1, rare + (times[w] == 1))
    assert {(q, t): (n, rare) for q, t, n, rare in found.collect()} == want
    assert "Generate explode(sequence" not in plan(found)


@pytest.fixture(scope="module")
def parts(spark, tmp_path_factory):
    """Parts with gaps and a repeated key, and line items on them."""
    d, rng = str(tmp_path_factory.mktemp("parts")), random.Random(9)
    keys = [k for k in range(45, 110) if k % 13] + [60]
    spark.createDataFrame([(k,) for k in keys], "p_partkey long").write.parquet(f"{d}/part.parquet")
    items = [(i // 3, i % 3, rng.randrange(44, 112), rng.randrange(90), float(rng.randrange(1, 51)), rng.choice((0.0, 0.05)), rng.choice("ANR"), rng.choice("OF")) for i in range(3000)]
    schema = "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long, l_quantity double, l_discount double, l_returnflag string, l_linestatus string"
    spark.createDataFrame(items, schema).write.parquet(f"{d}/lineitem.parquet")
    return d


@pytest.mark.parametrize("strands", ["single", "double"])
def test_reads_take_one_join(spark, parts, strands):
    sql, made = (derived.shred(), derived.shred_reads) if strands == "single" else (derived.shred_two_strands(), derived.shred_reads_two_strands)
    reads = made(spark, parts)
    want = derived.read_sql(spark, parts, sql, "part", "lineitem")
    assert sorted(r[0] for r in reads.collect()) == sorted(r[0] for r in want.collect())
    assert sum("Join" in line and "l_partkey" in line for line in plan(reads).splitlines()) == 1


@pytest.mark.parametrize("name", ["join_left_semi", "join_left_anti", "join_shuffle_hash", "join_sort_merge"])
def test_edges_are_joined_by_id(spark, parts, name):
    found = workloads.queries()[name](spark, parts)
    edges = [r[0] for r in workloads.queries()["kmer_filter"](spark, parts).select("kmer").collect()]
    out, want = {}, []
    for e in edges:
        out.setdefault(e[:-1], []).append(e[1:])
    for e in edges:
        after = out.get(e[1:], [])
        want += [(e[:-1], t) for t in after] if name.startswith("join_s") else [(e[:-1], e[1:])] if bool(after) == (name == "join_left_semi") else []
    assert sorted(tuple(r) for r in found.collect()) == sorted(want)
    below = plan(found).split("Join", 1)[1]
    assert "conv(" not in below


@pytest.mark.parametrize("name", ["type_histogram", "k_diagnostic"])
def test_each_k_gives_its_exchanges_back(spark, parts, name):
    found = workloads.queries()[name](spark, parts)
    assert {r["k"] for r in found.collect()} == {15, 21, 31}
    assert "Exchange" not in physical(found)


def test_minimizer_runs_are_counted_in_numpy(spark, parts):
    found = workloads.queries()["kmer_count_minimizer"](spark, parts)
    assert sorted(found.collect()) == sorted(workloads.queries()["kmer_count_expressions"](spark, parts).collect())
    assert "array_min" not in plan(found)


def test_tip_fixpoint_is_spelled_in_numpy(spark, parts):
    found = workloads.queries()["tip_fixpoint_relay"](spark, parts)
    assert "conv(" not in plan(found)
    known = {r[0] for r in workloads.queries()["kmer_filter"](spark, parts).select("kmer").collect()}
    rows = found.collect()
    assert rows and all(r.vertex[1:] == r.nbr[:-1] if r.port else r.nbr[1:] == r.vertex[:-1] for r in rows)
    assert {r.vertex + r.nbr[-1] if r.port else r.nbr + r.vertex[-1] for r in rows} <= known


def test_tip_phases_give_their_tables_back(spark, tmp_path):
    half = storage.materialize(graph_build.build(spark.createDataFrame([(s,) for s in random_reads(3, errors=20)], "seq string"), 15))
    before = set(storage._roots)
    left, contigs, phases, _ = tips.remove(half, merge.contigs(half.limit(0), 15), 15, 30, method="jump")
    assert phases and left.count() and not contigs.count()
    assert len(set(storage._roots) - before) <= 4  # the graph, and what labelling no half-edge made


@pytest.mark.parametrize(("strands", "ids"), [("single", "packed"), ("double", "packed"), ("single", "string")])
def test_tips_are_relayed_by_segments(spark, strands, ids):
    rng = random.Random(8)
    main, twig, *ends = ("".join(rng.choices("ACGT", k=n)) for n in (200, 8, 5, 5))
    # a twig with two ends: it is a tip only once they are gone
    seqs = [*random_reads(3, errors=40), main, *(main[:90] + twig + e for e in ends)]
    half = storage.materialize(graph_build.build(spark.createDataFrame([(s,) for s in seqs], "seq string"), 15, 0, strands, ids))
    none = merge.contigs(half.limit(0), 15, strands=strands)
    log = SuperstepLog()
    (relay, _, phases, n), (jump, _, same, m) = (tips.remove(half, none, 15, 30, log if x == "relay" else None, x) for x in ("relay", "jump"))
    assert sorted(relay.collect()) == sorted(jump.collect())
    assert (phases, n) == (same, m) and phases > 1 and n > 250
    # a request of one vertex a superstep takes 16 in the first phase alone
    if ids == "packed":
        assert log.supersteps < 16


def test_pointers_of_segments_are_doubled(spark):
    rng = random.Random(8)
    main, twig, *ends = ("".join(rng.choices("ACGT", k=n)) for n in (200, 8, 5, 5))
    seqs = [*random_reads(3, errors=40), main, *(main[:90] + twig + e for e in ends)]
    half = storage.materialize(graph_build.build(spark.createDataFrame([(s,) for s in seqs], "seq string"), 15))
    log = SuperstepLog()
    _, _, phases, deleted = tips.remove(half, merge.contigs(half.limit(0), 15), 15, 30, log, "jump")
    # pointers of vertices, in every phase again, are more
    assert phases > 1 and deleted and 8 * sum(r[3] for r in log.rows) < half.count()


def test_an_assembly_keeps_its_graph_only(spark):
    reads = spark.createDataFrame([(s,) for s in random_reads(4, errors=20)], "seq string")
    before = set(storage._roots)
    found = assemble(reads, 15, 0, 30, 3, 2)
    assert found.contigs.count() and len(set(storage._roots) - before) <= 2
