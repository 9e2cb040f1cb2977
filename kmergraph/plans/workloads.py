"""Registered queries of the assembly engine and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kmergraph.functions import codec
from kmergraph.operators import bubbles, graph_build, labels, list_rank, measures, merge, superkmers, tips, vertex_types
from kmergraph.operators.components import components
from kmergraph.plans import oracle, surface
from kmergraph.plans.assemble import assemble
from kmergraph.sources import derived
from kmergraph.storage import materialize, sweep_shuffles

K, THETA, TIP, EDIT = 21, 1, 42, 3
Query = Callable[[SparkSession, str], DataFrame]
_found: dict[str, tuple[Query, str | None]] = {}


def register(name: str, sql: str | None = None):
    def keep(fn: Query) -> Query:
        _found[name] = (fn, sql)
        return fn

    return keep


def _table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def _counts(spark: SparkSession, d: str, k: int = K, theta: int = 0) -> DataFrame:
    return graph_build.count_kp1(derived.shred_reads(spark, d), k, above=theta)


def _half(spark: SparkSession, d: str, k: int = K, theta: int = THETA) -> DataFrame:
    return materialize(graph_build.half_edges(_counts(spark, d, k, theta), k))


def _named(df: DataFrame, k: int = K, name: str = "kmer") -> DataFrame:
    return df.select(codec.unpack("kp1", k + 1).alias(name), "cov")


def _name(c: str, k: int = K):
    return F.when(F.col(c).isNotNull(), codec.unpack(c, k)).alias(c)


@register("kmer_count", oracle.edges(oracle.SHRED, K, 0))
def kmer_count(spark, d):
    return _named(_counts(spark, d))


@register("kmer_count_no_combiner", oracle.edges(oracle.SHRED, K, 0))
def kmer_count_no_combiner(spark, d):
    return _named(graph_build.count_kp1(derived.shred_reads(spark, d), K, counting="none"))


@register("kmer_count_expressions", oracle.edges(oracle.SHRED, K, 0))
def kmer_count_expressions(spark, d):
    return _named(graph_build.count_kp1(derived.shred_reads(spark, d), K, counting="combine"))


@register("kmer_count_minimizer", oracle.edges(oracle.SHRED, K, 0))
def kmer_count_minimizer(spark, d):
    return _named(graph_build.count_kp1(derived.shred_reads(spark, d), K, counting="minimizer"))


@register("kmer_count_string_ids", oracle.edges(oracle.SHRED, K, 0))
def kmer_count_string_ids(spark, d):
    return graph_build.count_kp1(derived.shred_reads(spark, d), K, ids="string").withColumnRenamed("kp1", "kmer")


@register("kmer_count_k32", oracle.edges(oracle.SHRED, 31, 0))
def kmer_count_k32(spark, d):
    return _named(_counts(spark, d, 31), 31)


@register("kmer_count_wide", oracle.edges(oracle.SHRED, 41, 0))
def kmer_count_wide(spark, d):
    """k beyond 31: two longs a key."""
    wide = graph_build.kp1_mers(derived.shred_reads(spark, d), 41).select(codec.pack_wide("kmer", 42).alias("w"))
    return wide.groupBy("w").agg(F.count(F.lit(1)).alias("cov")).select(codec.unpack_wide("w", 42).alias("kmer"), "cov")


@register("kmer_filter", oracle.edges(oracle.SHRED, K, 1))
def kmer_filter(spark, d):
    return _named(_counts(spark, d, theta=1))


@register(
    "kmer_count_by_reads",
    f"SELECT kmer, count(*) AS cov FROM (SELECT DISTINCT id, kmer FROM ({oracle.kmers(f'SELECT row_number() OVER () AS id, seq FROM ({oracle.SHRED}) r9', K + 1, ', id')}) q) z GROUP BY kmer",
)
def kmer_count_by_reads(spark, d):
    return _named(graph_build.count_kp1(derived.shred_reads(spark, d), K, coverage="reads"))


@register("kmer_spectrum", f"SELECT cov, count(*) AS n FROM ({oracle.edges(oracle.SHRED, K, 0)}) x GROUP BY cov")
def kmer_spectrum(spark, d):
    return measures.coverage_histogram(_counts(spark, d))


_BIT = "CASE {0} WHEN 'A' THEN 1 WHEN 'C' THEN 2 WHEN 'G' THEN 4 ELSE 8 END"


@register(
    "dbg_vertices",
    f"""WITH e AS (SELECT kmer, cov FROM ({oracle.edges(oracle.SHRED, K, THETA)}) x), h AS (
    SELECT substr(kmer, 1, {K}) AS vertex, 0 AS ib, {_BIT.format(f"substr(kmer, {K + 1}, 1)")} AS ob, 0 AS ic, cov AS oc FROM e
    UNION ALL SELECT substr(kmer, 2, {K}), {_BIT.format("substr(kmer, 1, 1)")}, 0, cov, 0 FROM e)
    SELECT vertex, CAST(bit_or(ib) AS INT) AS in_bits, CAST(bit_or(ob) AS INT) AS out_bits, CAST(sum(ic) AS BIGINT) AS in_cov,
    CAST(sum(oc) AS BIGINT) AS out_cov FROM h GROUP BY vertex""",
)
def dbg_vertices(spark, d):
    adj = graph_build.adjacency(_counts(spark, d, theta=THETA), K)
    total = lambda a, b: sum((F.get("cov", i) for i in range(a, b)), F.lit(0)).cast("long")
    return adj.select(codec.unpack("vid", K).alias("vertex"), "in_bits", "out_bits", total(0, 4).alias("in_cov"), total(4, 8).alias("out_cov"))


@register(
    "adjacency_neighbours",
    f"""WITH e AS (SELECT kmer FROM ({oracle.edges(oracle.SHRED, K, THETA)}) x)
    SELECT substr(kmer, 1, {K}) AS vertex, true AS is_out, substr(kmer, 2, {K}) AS nbr FROM e
    UNION ALL SELECT substr(kmer, 2, {K}), false, substr(kmer, 1, {K}) FROM e""",
)
def adjacency_neighbours(spark, d):
    """Neighbour ids decoded from the bitmaps."""
    adj = graph_build.adjacency(_counts(spark, d, theta=THETA), K)
    near = adj.select("vid", F.explode(codec.neighbours("vid", "in_bits", "out_bits", K)).alias("x"))
    return near.select(codec.unpack("vid", K).alias("vertex"), F.col("x.out").alias("is_out"), codec.unpack("x.id", K).alias("nbr"))


@register("vertex_types", oracle.query(oracle.graph(oracle.SHRED, K, THETA), "SELECT vertex, deg_in, deg_out, vtype FROM deg"))
def q_vertex_types(spark, d):
    types = vertex_types.classify(graph_build.half_edges(_counts(spark, d, theta=THETA), K))
    return types.select(codec.unpack("vid", K).alias("vertex"), F.col("d0").alias("deg_in"), F.col("d1").alias("deg_out"), "vtype")


@register(
    "type_histogram",
    " UNION ALL ".join(
        f"SELECT * FROM (WITH {oracle.graph(oracle.SHRED, k, THETA)} SELECT {k} AS k, vtype, count(*) AS n FROM deg GROUP BY vtype) t{k}" for k in (15, 21, 31)
    ),
)
def q_type_histogram(spark, d):
    out = None
    for k in (15, 21, 31):
        one = measures.type_histogram(graph_build.half_edges(_counts(spark, d, k, THETA), k)).select(F.lit(k).alias("k"), "vtype", "n")
        # a k's exchanges are given back before the next one's
        one = materialize(one)
        sweep_shuffles(spark)
        out = one if out is None else out.unionByName(one)
    return out


@register(
    "contig_ends",
    oracle.query(
        oracle.graph(oracle.SHRED, K, THETA),
        """SELECT d.vertex, d.vtype = '1' AS is_dead_end FROM deg d LEFT JOIN (
          SELECT e.s AS vertex FROM e JOIN deg j ON j.vertex = e.p WHERE j.vtype = 'm-n' UNION SELECT e.p FROM e JOIN deg j ON j.vertex = e.s WHERE j.vtype = 'm-n'
        ) told ON told.vertex = d.vertex WHERE d.vtype <> 'm-n' AND (d.vtype = '1' OR told.vertex IS NOT NULL)""",
    ),
)
def q_contig_ends(spark, d):
    return labels.contig_ends(_half(spark, d)).select(codec.unpack("vid", K).alias("vertex"), "is_dead_end")


_LABELS = oracle.query(
    oracle.walks(oracle.SHRED, K, THETA), "SELECT cur AS vertex, start AS end_a, fin AS end_b, pos FROM walk JOIN ends USING (start)"
)


@register("contig_labels", _LABELS)
def contig_labels(spark, d):
    found = labels.label(_half(spark, d), k=K).filter("NOT is_cycle")
    return found.select(codec.unpack("vid", K).alias("vertex"), _name("end_a"), _name("end_b"), F.col("rank").alias("pos"))


def _walked(walk):
    def run(spark, d):
        half = materialize(graph_build.half_edges(graph_build.filter_low(graph_build.count_kp1(derived.event_reads(spark, d), 5), 1), 5))
        return walk(half).select(codec.unpack("vid", 5).alias("vertex"), _name("end_a", 5), F.col("rank").alias("pos"))

    return run


_EVENT_WALK = oracle.query(oracle.walks(f"SELECT unnest(string_split_regex(seq, '[^ACGT]+')) AS seq FROM ({derived.EVENT_SQL}) ev", 5, 1), "SELECT cur AS vertex, start AS end_a, pos FROM walk")
for _walk, _fn in (
    ("doubling", lambda half: labels.label(half).filter("NOT is_cycle")), ("linear", labels.linear_walk), ("recursive_sql", labels.recursive_walk),
):
    register(f"event_labels_{_walk}", _EVENT_WALK)(_walked(_fn))


@register("cycle_labels", oracle.query(oracle.cycles(oracle.FOLD, 31, 1), "SELECT origin AS vertex, min(cur) AS label FROM loops GROUP BY origin"))
def cycle_labels(spark, d):
    reads = derived.folded(spark, d, "documents")
    counts = materialize(graph_build.count_kp1(reads, 31, above=1))
    sweep_shuffles(spark)
    found = labels.label(graph_build.half_edges(counts, 31), k=31, own=counts)
    return found.filter("is_cycle").select(codec.unpack("vid", 31).alias("vertex"), _name("label", 31))


def _contigs(spark, d, **options) -> DataFrame:
    made = merge.contigs(_half(spark, d), K, **options).filter("NOT is_cycle")
    return made.select("seq", F.col("len").cast("long").alias("len"), "cov", _name("nb_left"), _name("nb_right"))


_CONTIG = oracle.contigs(oracle.SHRED, K, THETA)


@register("contigs", oracle.query(_CONTIG, "SELECT * FROM contig"))
def q_contigs(spark, d):
    return _contigs(spark, d)


@register("contigs_pandas_walk", oracle.query(_CONTIG, "SELECT * FROM contig"))
def contigs_pandas_walk(spark, d):
    return _contigs(spark, d, method="walk")


@register("contigs_segmented", oracle.query(_CONTIG, "SELECT * FROM contig"))
def contigs_segmented(spark, d):
    return _contigs(spark, d, segment=64)


_NO_TIPS = f"SELECT * FROM contig WHERE NOT ((nb_left IS NULL OR nb_right IS NULL) AND len <= {TIP})"


@register("contigs_no_short_tips", oracle.query(_CONTIG, _NO_TIPS))
def contigs_no_short_tips(spark, d):
    return _contigs(spark, d, tip_len=TIP)


@register(
    "bubble_groups",
    oracle.query(_CONTIG, "SELECT nb_left, nb_right, count(*) AS n FROM contig WHERE nb_left <> nb_right GROUP BY nb_left, nb_right HAVING count(*) > 1"),
)
def bubble_groups(spark, d):
    return _contigs(spark, d).filter("nb_left <> nb_right").groupBy("nb_left", "nb_right").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")


_BUBBLES = oracle.query(
    f"""{_CONTIG},
    ranked AS (SELECT *, row_number() OVER (PARTITION BY nb_left, nb_right ORDER BY cov DESC, seq) AS r FROM ({_NO_TIPS}) c0
      WHERE nb_left <> nb_right),
    greedy AS (
      SELECT nb_left, nb_right, CAST(1 AS BIGINT) AS r, [seq] AS kept FROM ranked WHERE r = 1
      UNION ALL SELECT g.nb_left, g.nb_right, x.r, CASE WHEN len(list_filter(g.kept, lambda y: levenshtein(y, x.seq) <= {EDIT})) > 0
        THEN g.kept ELSE list_append(g.kept, x.seq) END
      FROM greedy g JOIN ranked x ON x.nb_left = g.nb_left AND x.nb_right = g.nb_right AND x.r = g.r + 1),
    final AS (SELECT nb_left, nb_right, arg_max(kept, r) AS kept FROM greedy GROUP BY nb_left, nb_right)""",
    f"""SELECT seq, cov FROM ({_NO_TIPS}) c1 WHERE nb_left IS NULL OR nb_right IS NULL OR nb_left = nb_right
    UNION ALL SELECT x.seq, x.cov FROM ranked x JOIN final f USING (nb_left, nb_right) WHERE list_contains(f.kept, x.seq)""",
)


@register("bubble_filter", _BUBBLES)
def bubble_filter(spark, d):
    made = materialize(merge.contigs(_half(spark, d), K, tip_len=TIP).filter("NOT is_cycle"))
    return bubbles.filter_bubbles(made, EDIT).select("seq", "cov")


@register("bubble_filter_pairs", _BUBBLES)
def bubble_filter_pairs(spark, d):
    made = materialize(merge.contigs(_half(spark, d), K, tip_len=TIP).filter("NOT is_cycle"))
    return bubbles.filter_bubbles(made, EDIT, method="pairs").select("seq", "cov")


def _assembled(rounds):
    def run(spark, d):
        g = assemble(derived.shred_reads(spark, d), K, THETA, TIP, EDIT, rounds)
        return g.contigs.select("seq", F.col("len").cast("long").alias("len"))

    return run


for _rounds in (1, 2, 3, "fixpoint"):
    register(f"assemble_{_rounds}")(_assembled(_rounds))
register("assemble_no_bubbles")(
    lambda spark, d: assemble(derived.shred_reads(spark, d), K, THETA, TIP, EDIT, 2, skip=("bubbles",)).contigs.select("seq", F.col("len").cast("long").alias("len"))
)
register("assemble_no_tips")(
    lambda spark, d: assemble(derived.shred_reads(spark, d), K, THETA, TIP, EDIT, 2, skip=("tips",)).contigs.select("seq", F.col("len").cast("long").alias("len"))
)


@register("assemble_folded_documents")
def assemble_folded_documents(spark, d):
    """Texts as reads: cycles, tips that only the relay finds."""
    g = assemble(derived.folded(spark, d, "documents"), 31, 1, 62, 3, 2)
    return g.contigs.select("seq", F.col("len").cast("long").alias("len"))


@register("tip_report_events")
def tip_report_events(spark, d):
    """What each step of one round drops on the events graph: (step, paths, dropped, phases)."""
    g = assemble(graph_build.clean(derived.event_reads(spark, d)), 5, 1, 5, 1, 1)
    return spark.createDataFrame([(r["step"], r.get("paths"), r["dropped"], r.get("phases")) for r in g.report], "step string, paths long, dropped long, phases long")


_TIP_PHASE = oracle.query(
    f"""{oracle.graph(oracle.SHRED, K, THETA)},
    nb AS MATERIALIZED (SELECT x.*, c.vtype AS own, d.vtype AS kind FROM (SELECT p AS v, s AS w, true AS fwd FROM e UNION ALL SELECT s, p, false FROM e) x
      JOIN deg c ON c.vertex = x.v JOIN deg d ON d.vertex = x.w),
    passed AS (
      SELECT vertex AS origin, vertex AS cur, CAST(NULL AS BOOLEAN) AS fwd, {K} AS len, 'start' AS kind FROM deg WHERE vtype = '1'
      UNION ALL SELECT q.origin, n.w, n.fwd, q.len + CASE WHEN n.kind = 'm-n' THEN 0 ELSE 1 END, n.kind FROM passed q JOIN nb n ON n.v = q.cur
      WHERE (q.kind = 'start' OR (q.kind = '1-1' AND n.fwd = q.fwd)) AND q.len + CASE WHEN n.kind = 'm-n' THEN 0 ELSE 1 END <= {TIP})""",
    """SELECT DISTINCT cur AS vertex FROM passed WHERE kind <> 'm-n' AND origin IN (SELECT origin FROM passed WHERE kind IN ('1', 'm-n'))""",
)


def _bare(half: DataFrame) -> DataFrame:
    """Half-edges among k-mers as linked ones: none leads through a contig."""
    return half.withColumns({"via": F.lit(None).cast(half.schema["vid"].dataType), "weight": F.lit(0)})


def _tip_phase(method):
    def run(spark, d):
        gone = tips.phase(_bare(_half(spark, d)), K, TIP, method)
        return gone.select(codec.unpack("id", K).alias("vertex"))

    return run


def _tip_fixpoint(method):
    def run(spark, d):
        """Half-edges that no phase deletes any more, on the k-mers before any merging."""
        half = _half(spark, d)
        none = merge.contigs(half.limit(0), K)
        half, _, _, _ = tips.remove(half, none, K, TIP, method=method)
        return superkmers.spelled(half.select(F.col("vid").alias("vertex"), "port", "nbr", "cov"), K, "vertex", "nbr")

    return run


for _method in ("relay", "jump"):
    register(f"tip_phase_{_method}", _TIP_PHASE)(_tip_phase(_method))
    register(f"tip_fixpoint_{_method}")(_tip_fixpoint(_method))


@register(
    "assembly_stats",
    oracle.query(
        f"{_CONTIG}, c AS ({_NO_TIPS}), r AS (SELECT len, sum(len) OVER (ORDER BY len DESC, seq ROWS UNBOUNDED PRECEDING) AS u, sum(len) OVER () AS t FROM c)",
        "SELECT count(*) AS n_contigs, CAST(sum(len) AS BIGINT) AS total_len, max(len) AS longest, max(CASE WHEN u >= t / 2.0 THEN len END) AS n50 FROM r",
    ),
)
def assembly_stats(spark, d):
    c = materialize(_contigs(spark, d, tip_len=TIP))
    return measures.basic(c).join(measures.nx(c)).select("n_contigs", "total_len", "longest", F.col("nx").alias("n50"))


_TRUTH = f"SELECT string_agg(block, '' ORDER BY k) AS seq FROM ({derived.genome()}) gg"


def _truth(spark, d) -> DataFrame:
    """True (k+1)-mers come from overlapping stretches of blocks: no row holds the genome."""
    blocks = derived.genome_blocks(spark, d).select("k", "block")
    joined = blocks
    for i in (1, 2):
        joined = joined.join(blocks.select((F.col("k") - i).alias("k"), F.col("block").alias(f"b{i}")), "k", "left")
    return joined.select(F.concat_ws("", "block", "b1", "b2").alias("seq"))


@register(
    "genome_fraction",
    oracle.query(
        f"{_CONTIG}, t AS (SELECT DISTINCT kmer FROM ({oracle.kmers(_TRUTH, K + 1)}) q1), c AS (SELECT DISTINCT kmer FROM ({oracle.kmers('SELECT seq FROM contig', K + 1)}) q2)",
        "SELECT (SELECT count(*) FROM t) AS true_kmers, (SELECT count(*) FROM t JOIN c USING (kmer)) AS found_kmers, (SELECT count(*) FROM c WHERE kmer NOT IN (SELECT kmer FROM t)) AS wrong_kmers",
    ),
)
def q_genome_fraction(spark, d):
    return measures.genome_fraction(_contigs(spark, d), _truth(spark, d), K)


@register(
    "edge_precision_recall",
    f"""WITH e AS (SELECT kmer FROM ({oracle.edges(oracle.SHRED, K, THETA)}) x), t AS (SELECT DISTINCT kmer FROM ({oracle.kmers(_TRUTH, K + 1)}) q1)
    SELECT (SELECT count(*) FROM e JOIN t USING (kmer)) / (SELECT count(*) FROM e) AS "precision", (SELECT count(*) FROM e JOIN t USING (kmer)) / (SELECT count(*) FROM t) AS recall""",
)
def edge_precision_recall(spark, d):
    from kmergraph.operators.graph_build import windows

    return measures.precision_recall(_named(_counts(spark, d, theta=THETA)), windows(_truth(spark, d), K + 1))


@register(
    "k_diagnostic",
    " UNION ALL ".join(
        f"SELECT * FROM (WITH {oracle.graph(oracle.SHRED, k, 0)} SELECT {k} AS k, (SELECT count(*) FROM ({oracle.SHRED}) l WHERE length(seq) <= {k}) AS reads_lost, "
        f"count(*) AS n_vertices, count(*) FILTER (vtype = 'm-n') / count(*) AS share_ambiguous FROM deg) d{k}" for k in (15, 21, 31)
    ),
)
def k_diagnostic(spark, d):
    return measures.k_diagnostic(materialize(derived.shred_reads(spark, d)), [15, 21, 31])


@register("euler_check")
def euler_check(spark, d):
    return measures.euler_check(_half(spark, d))


def _typed(name: str, reads, sql: str, k: int, theta: int):
    """Vertex types of a derived read set."""
    def run(spark, d):
        half = graph_build.build(graph_build.clean(reads(spark, d)), k, theta)
        t = vertex_types.classify(half)
        return t.select(codec.unpack("vid", k).alias("vertex"), F.col("d0").alias("deg_in"), F.col("d1").alias("deg_out"), "vtype")

    split = f"SELECT unnest(string_split_regex(seq, '[^ACGT]+')) AS seq FROM ({sql}) s0"
    register(name, oracle.query(oracle.graph(split, k, theta), "SELECT vertex, deg_in, deg_out, vtype FROM deg"))(run)


_typed("doc_dbg", lambda s, d: derived.folded(s, d, "documents"), oracle.FOLD, 31, 1)
_typed("event_dbg", derived.event_reads, derived.EVENT_SQL, 5, 1)
_typed("customer_paths", derived.order_reads, derived.ORDER_SQL, 3, 0)


@register("conversation_kmers", f"SELECT role, kmer, count(*) AS cov FROM ({oracle.kmers(derived.fold_conversations(oracle.G), 12, ', role')}) x GROUP BY role, kmer HAVING count(*) > 1")
def conversation_kmers(spark, d):
    w = graph_build.windows(derived.folded(spark, d, "conversations"), 12, "role")
    return w.groupBy("role", "kmer").agg(F.count(F.lit(1)).alias("cov")).filter("cov > 1")


@register("page_kmers", f"SELECT kmer, count(*) AS cov FROM ({oracle.kmers(derived.fold_pages(oracle.G), 16)}) x GROUP BY kmer HAVING count(*) > 1")
def page_kmers(spark, d):
    return graph_build.filter_low(_named(graph_build.count_kp1(derived.folded(spark, d, "pages"), 15), 15), 1)


@register("benchmark_overlap", f"SELECT kmer FROM ({oracle.kmers(derived.fold_benchmark(oracle.G), 25)}) a INTERSECT SELECT kmer FROM ({oracle.kmers(oracle.FOLD, 25)}) b")
def benchmark_overlap(spark, d):
    a, b = (derived.folded(spark, d, t).select("seq", F.lit(t).alias("side")) for t in ("benchmark", "documents"))

    def shared(found):
        sides = [found[t][0] for t in ("benchmark", "documents") if t in found]
        return {"kmer": superkmers.text(np.intersect1d(*sides, assume_unique=True) if len(sides) == 2 else sides[0][:0], 25)}

    return superkmers.by_bucket(superkmers.windows_by_bucket(a.unionByName(b), 25, tag="side"), 25, shared, "kmer string")


def _event_lists(spark, d) -> DataFrame:
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _table(spark, d, "events").select(F.col("event_id").alias("id"), F.lead("event_id").over(w).alias("next"))


@register(
    "list_rank_events",
    "SELECT event_id, first_value(event_id) OVER w AS head, row_number() OVER w - 1 AS rank FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)",
)
def list_rank_events(spark, d):
    return list_rank.rank(_event_lists(spark, d)).withColumnRenamed("id", "event_id")


def _order_part_edges(spark, d, which: str = "true") -> DataFrame:
    o = _table(spark, d, "orders").filter(which).select("o_orderkey", F.concat(F.lit("c"), "o_custkey").alias("src"))
    line = _table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.concat(F.lit("p"), "l_partkey").alias("dst"))
    return o.join(line, "o_orderkey").select("src", "dst")


_CC = """WITH RECURSIVE e AS (SELECT DISTINCT 'c' || o_custkey AS a, 'p' || l_partkey AS b FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_orderkey % 97 = 0),
 u AS (SELECT a, b FROM e UNION SELECT b, a FROM e), r AS (SELECT a AS id, a AS x FROM u UNION SELECT r.id, u.b FROM r JOIN u ON u.a = r.x)
 SELECT id, min(x) AS component FROM r GROUP BY id"""
for _method in ("star", "doubling", "hashmin"):
    register("cc_orders" if _method == "star" else f"cc_orders_{_method}", _CC)(lambda spark, d, m=_method: components(_order_part_edges(spark, d, "o_orderkey % 97 = 0"), m))
    # the whole graph: the recursive SQL is too slow on it, the tests hold it against a walk
    register("cc_orders_whole" if _method == "star" else f"cc_orders_whole_{_method}")(lambda spark, d, m=_method: components(_order_part_edges(spark, d), m))


@register("cc_supplier_nation", "SELECT 's' || s_suppkey AS id, min('n' || s_nationkey) OVER (PARTITION BY s_nationkey) AS component FROM supplier UNION SELECT 'n' || s_nationkey, 'n' || s_nationkey FROM supplier")
def cc_supplier_nation(spark, d):
    s = _table(spark, d, "supplier").select(F.concat(F.lit("s"), "s_suppkey").alias("src"), F.concat(F.lit("n"), "s_nationkey").alias("dst"))
    return components(s)


@register("edge_lines_to_vertices", "SELECT o_custkey AS id, string_agg(CAST(o_orderkey AS VARCHAR), ',' ORDER BY o_orderkey) AS nbrs FROM orders GROUP BY o_custkey")
def edge_lines_to_vertices(spark, d):
    v = graph_build.group_edges(_table(spark, d, "orders"), "o_custkey", "o_orderkey")
    return v.select(F.col("o_custkey").alias("id"), F.array_join(F.col("nbrs").cast("array<string>"), ",").alias("nbrs"))


_CANON = f"SELECT least(kmer, reverse(translate(kmer, 'ACGT', 'TGCA'))) AS kmer, count(*) AS cov FROM ({oracle.kmers(derived.shred_two_strands(), K + 1)}) x GROUP BY 1"


@register("two_strand_kmers", _CANON)
def two_strand_kmers(spark, d):
    return _named(graph_build.count_kp1(derived.shred_reads_two_strands(spark, d), K, "double"))


@register("two_strand_contigs")
def two_strand_contigs(spark, d):
    half = materialize(graph_build.build(derived.shred_reads_two_strands(spark, d), K, THETA, "double"))
    return merge.contigs(half, K, strands="double").select("seq", F.col("len").cast("long").alias("len"), "cov")


@register("embedding_kmers", f"SELECT kmer, count(*) AS cov FROM ({oracle.kmers(derived.EMBEDDING_SQL, 6)}) x GROUP BY kmer")
def embedding_kmers(spark, d):
    return _named(graph_build.count_kp1(derived.embedding_reads(spark, d), 5), 5)


@register(
    "label_novelty",
    f"""WITH w AS (SELECT kmer, doc_id FROM ({oracle.kmers(oracle.FOLD, 16, ', doc_id')}) a), n AS (SELECT kmer, count(*) AS cov FROM w GROUP BY kmer)
    SELECT quality, toxic, count(*) AS windows, count(*) FILTER (cov = 1) AS rare FROM w JOIN n USING (kmer) JOIN labels USING (doc_id) GROUP BY quality, toxic""",
)
def label_novelty(spark, d):
    """A document's windows carry its labels; a bucket has all occurrences of its windows."""
    both = _table(spark, d, "labels").select("doc_id", F.struct("quality", "toxic").alias("x"))
    own = both.groupBy("doc_id").agg(F.sort_array(F.collect_list("x")).alias("xs"))
    docs = derived.folded(spark, d, "documents").select("doc_id", "seq")
    reads = docs.join(own.select("doc_id", F.to_json("xs").alias("labels")), "doc_id", "left")

    def novelty(found):
        tags = list(found)
        n = [len(found[t][0]) for t in tags]
        codes, of = np.concatenate([found[t][0] for t in tags]), np.repeat(np.arange(len(tags)), n)
        times = np.concatenate([found[t][1] for t in tags])
        order = np.argsort(codes)
        code = codes[order]
        alone = np.append(True, code[1:] != code[:-1]) & np.append(code[1:] != code[:-1], True)
        rare = np.bincount(of[order][alone & (times[order] == 1)], minlength=len(tags))
        return {"tag": pa.array(tags, pa.string()), "windows": [int(found[t][1].sum()) for t in tags], "rare": rare.astype(np.int64)}

    rows = superkmers.windows_by_bucket(reads, 16, tag="labels")
    per = superkmers.by_bucket(rows, 16, novelty, "tag string, windows long, rare long")
    per = per.filter("tag IS NOT NULL").groupBy("tag").agg(F.sum("windows").alias("windows"), F.sum("rare").alias("rare"))
    each = per.select(F.explode(F.from_json("tag", own.schema["xs"].dataType)).alias("x"), "windows", "rare")
    return each.groupBy("x.quality", "x.toxic").agg(F.sum("windows").alias("windows"), F.sum("rare").alias("rare"))


def queries() -> dict[str, Query]:
    return {name: fn for name, (fn, _) in _found.items()} | surface.queries()


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _found.items() if sql} | surface.oracle_sql()
