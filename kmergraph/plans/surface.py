"""Surrounding operators as queries: scans, joins, aggregations, windows, sorts, sets, functions, UDFs, sources.

Each is the DataFrame form of an operator on the given tables or on the k-mer counts of the sheared reads, beside the
DuckDB SQL that checks it.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kmergraph.functions import codec
from kmergraph.operators import graph_build, superkmers
from kmergraph.plans import oracle
from kmergraph.sources import derived

K = 21
Query = Callable[[SparkSession, str], DataFrame]
_found: dict[str, tuple[Query, str | None]] = {}
_KC = f"SELECT kmer, cov FROM ({oracle.edges(oracle.SHRED, K, 1)}) kc0"


def register(name: str, sql: str | None = None):
    def keep(fn: Query) -> Query:
        _found[name] = (fn, sql)
        return fn

    return keep


def _t(spark, d, name) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def _kc(spark, d) -> DataFrame:
    """(kmer, cov) of the sheared reads, coverage above 1."""
    counts = graph_build.count_kp1(derived.shred_reads(spark, d), K, above=1)
    return counts.select(codec.unpack("kp1", K + 1).alias("kmer"), "cov")


def _n():
    return F.count(F.lit(1))


def _edges_ps(spark, d) -> DataFrame:
    return _kc(spark, d).select(F.substring("kmer", 1, K).alias("p"), F.substring("kmer", 2, K).alias("s"), "cov")


_E = f"SELECT substr(kmer, 1, {K}) AS p, substr(kmer, 2, {K}) AS s, cov FROM ({_KC}) x0"


@register("scan_project_filter", f"SELECT length(seq) AS len, length(regexp_replace(seq, '[^GC]', '', 'g')) AS gc FROM ({oracle.SHRED}) r WHERE length(seq) > {K}")
def op_scan(spark, d):
    r = derived.shred_reads(spark, d).filter(F.length("seq") > K)
    return r.select(F.length("seq").alias("len"), F.length(F.regexp_replace("seq", "[^GC]", "")).alias("gc"))


def _edge_codes(spark, d) -> DataFrame:
    """(p, s): the edges as packed ids, which joins ship instead of texts."""
    counts = graph_build.count_kp1(derived.shred_reads(spark, d), K, above=1)
    return counts.select(codec.prefix("kp1").alias("p"), codec.suffix("kp1", K).alias("s"))


def _texts(pairs: DataFrame) -> DataFrame:
    return pairs.select(*[codec.unpack(c, K).alias(c) for c in pairs.columns])


def _two_hop(hint):
    def run(spark, d):
        e = _edge_codes(spark, d)
        b = e.select(F.col("p").alias("s"), F.col("s").alias("t"))
        return _texts(e.join(b.hint(hint), "s").select("p", "t"))

    return run


_HOPS = f"WITH e AS MATERIALIZED ({_E}) SELECT a.p, b.s AS t FROM e a JOIN e b ON b.p = a.s"
register("join_sort_merge", _HOPS)(_two_hop("merge"))
register("join_shuffle_hash", _HOPS)(_two_hop("shuffle_hash"))


@register("join_hash_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def op_join_bcast(spark, d):
    """The nation table has 25 rows by definition: a side of proven size."""
    return _t(spark, d, "customer").join(F.broadcast(_t(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(_n().alias("n"))


@register("join_left_semi", f"WITH e AS MATERIALIZED ({_E}) SELECT p, s FROM e SEMI JOIN (SELECT p AS q FROM e) o ON o.q = e.s")
def op_semi(spark, d):
    e = _edge_codes(spark, d)
    return _texts(e.join(e.select(F.col("p").alias("s")), "s", "left_semi").select("p", "s"))


@register("join_left_anti", f"WITH e AS MATERIALIZED ({_E}) SELECT p, s FROM e ANTI JOIN (SELECT p AS q FROM e) o ON o.q = e.s")
def op_anti(spark, d):
    e = _edge_codes(spark, d)
    return _texts(e.join(e.select(F.col("p").alias("s")), "s", "left_anti").select("p", "s"))


_DOCK = oracle.kmers(oracle.FOLD, 12, ", lang, source, doc_id")


@register("join_full_outer", f"WITH w AS ({_DOCK}) SELECT kmer, coalesce(a.n, 0) AS n_en, coalesce(b.n, 0) AS n_fr FROM (SELECT kmer, count(*) AS n FROM w WHERE lang = 'en' GROUP BY kmer) a FULL JOIN (SELECT kmer, count(*) AS n FROM w WHERE lang = 'fr' GROUP BY kmer) b USING (kmer)")
def op_outer(spark, d):
    docs = derived.folded(spark, d, "documents")
    a, b = (superkmers.counts(docs.filter(F.col("lang") == x), 12).withColumnRenamed("cov", f"n_{x}") for x in ("en", "fr"))
    joined = a.join(b, "kp1", "full_outer").na.fill(0, ["n_en", "n_fr"])
    return joined.select(codec.unpack("kp1", 12).alias("kmer"), "n_en", "n_fr")


@register("join_left_outer", "SELECT c_custkey, count(o_orderkey) AS n_orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def op_left(spark, d):
    o = _t(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey")
    return _t(spark, d, "customer").join(o, "c_custkey", "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n_orders"))


@register("join_cross_sweep", f"WITH h AS (SELECT cov, count(*) AS n FROM ({_KC}) x GROUP BY cov) SELECT theta, CAST(coalesce(sum(n) FILTER (cov > theta), 0) AS BIGINT) AS kept FROM h, (SELECT unnest([0, 1, 2, 3, 5]) AS theta) t GROUP BY theta")
def op_cross(spark, d):
    """A grid of five thresholds beside a histogram: both small whatever the input."""
    h = _kc(spark, d).groupBy("cov").agg(_n().alias("n"))
    grid = h.withColumn("theta", F.explode(F.array(*map(F.lit, (0, 1, 2, 3, 5)))))
    return grid.groupBy("theta").agg(F.coalesce(F.sum(F.when(F.col("cov") > F.col("theta"), F.col("n"))), F.lit(0)).alias("kept"))


@register("join_theta_nested_loop", "SELECT a.item_id AS a, b.item_id AS b FROM benchmark a JOIN benchmark b ON a.item_id < b.item_id AND levenshtein(substr(regexp_replace(a.text, '[^a-zA-Z ]', '', 'g'), 1, 50), substr(regexp_replace(b.text, '[^a-zA-Z ]', '', 'g'), 1, 50)) <= 38")
def op_theta(spark, d):
    """A join without an equality, on the small benchmark table only."""
    x = _t(spark, d, "benchmark").select("item_id", F.substring(F.regexp_replace("text", "[^a-zA-Z ]", ""), 1, 50).alias("t"))
    a, b = x.alias("a"), x.alias("b")
    near = (F.col("a.item_id") < F.col("b.item_id")) & (F.levenshtein("a.t", "b.t", 38) >= 0)
    return a.join(b, near).select(F.col("a.item_id").alias("a"), F.col("b.item_id").alias("b"))


_LETTERS = "SELECT item_id, regexp_replace(text, '[^a-zA-Z ]', '', 'g') AS t FROM benchmark"


@register("join_theta_whole_texts", f"WITH x AS ({_LETTERS}) SELECT a.item_id AS a, b.item_id AS b FROM x a JOIN x b ON a.item_id < b.item_id AND 3 * levenshtein(a.t, b.t) <= 2 * greatest(length(a.t), length(b.t))")
def op_theta_whole(spark, d):
    """``join_theta_nested_loop`` on all letters of the texts: edits for at most two thirds of the longer one."""
    x = _t(spark, d, "benchmark").select("item_id", F.regexp_replace("text", "[^a-zA-Z ]", "").alias("t"))
    a, b = x.alias("a"), x.alias("b")
    near = (F.col("a.item_id") < F.col("b.item_id")) & (3 * F.levenshtein("a.t", "b.t") <= 2 * F.greatest(F.length("a.t"), F.length("b.t")))
    return a.join(b, near).select(F.col("a.item_id").alias("a"), F.col("b.item_id").alias("b"))


@register("join_range_position", "SELECT b.lo, count(*) AS n FROM lineitem JOIN (SELECT p_partkey * 32 AS lo, p_partkey * 32 + 31 AS hi FROM part) b ON l_partkey * 32 + (l_linenumber * 3 + l_suppkey) % 32 BETWEEN b.lo AND b.hi GROUP BY b.lo")
def op_range(spark, d):
    """Interval join as an equality on buckets of the interval's length and a range filter."""
    at = _t(spark, d, "lineitem").select((F.col("l_partkey") * 32 + (F.col("l_linenumber") * 3 + F.col("l_suppkey")) % 32).alias("at"))
    blocks = _t(spark, d, "part").select((F.col("p_partkey") * 32).alias("lo"), (F.col("p_partkey") * 32 + 31).alias("hi"))
    span = 64
    bucketed = blocks.withColumn("b", F.explode(F.sequence(F.floor(F.col("lo") / span), F.floor(F.col("hi") / span))))
    joined = at.withColumn("b", F.floor(F.col("at") / span)).join(bucketed, "b").filter("at BETWEEN lo AND hi")
    return joined.groupBy("lo").agg(_n().alias("n"))


@register("join_asof_events", "SELECT c.event_id, p.event_id AS purchase FROM (SELECT * FROM events WHERE event_type = 'click') c ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) p ON c.user_id = p.user_id AND c.ts >= p.ts")
def op_asof(spark, d):
    """As-of join as one window: the last purchase at or before each click."""
    e = _t(spark, d, "events").filter(F.col("event_type").isin("click", "purchase"))
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    last = F.max(F.when(F.col("event_type") == "purchase", F.struct("ts", "event_id"))).over(w)
    return e.select("event_id", "event_type", last["event_id"].alias("purchase")).filter("event_type = 'click'").drop("event_type")


@register("join_interval_events", "SELECT s.event_id AS signup, e.event_id AS error FROM events s JOIN events e ON s.user_id = e.user_id AND e.ts >= s.ts AND e.ts <= s.ts + INTERVAL 1 HOUR WHERE s.event_type = 'signup' AND e.event_type = 'error'")
def op_interval(spark, d):
    e = _t(spark, d, "events")
    s = e.filter("event_type = 'signup'").select("user_id", F.col("ts").alias("t0"), F.col("event_id").alias("signup"))
    r = e.filter("event_type = 'error'").select("user_id", "ts", F.col("event_id").alias("error"))
    return s.join(r, "user_id").filter((F.col("ts") >= F.col("t0")) & (F.col("ts") <= F.col("t0") + F.expr("INTERVAL 1 HOUR"))).select("signup", "error")


@register("join_self_two_hop", "WITH l AS (SELECT event_id AS id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next FROM events) SELECT a.id, b.next AS second FROM l a LEFT JOIN l b ON b.id = a.next")
def op_doubling_once(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    nxt = _t(spark, d, "events").select(F.col("event_id").alias("id"), F.lead("event_id").over(w).alias("next"))
    return nxt.join(nxt.select(F.col("id").alias("next"), F.col("next").alias("second")), "next", "left").select("id", "second")


@register("agg_partial_final", f"SELECT substr(kmer, 1, 1) AS base, count(*) AS n, min(cov) AS lo, max(cov) AS hi, avg(cov) AS mean FROM ({_KC}) x GROUP BY 1")
def op_agg(spark, d):
    return _kc(spark, d).groupBy(F.substring("kmer", 1, 1).alias("base")).agg(_n().alias("n"), F.min("cov").alias("lo"), F.max("cov").alias("hi"), F.avg("cov").alias("mean"))


@register("agg_distinct", f"SELECT lang, count(DISTINCT kmer) AS n FROM ({_DOCK}) w GROUP BY lang")
def op_distinct(spark, d):
    """Every possible window has a bit; bitmaps of tasks are merged by an aggregation."""
    bits = superkmers.bitmaps(derived.folded(spark, d, "documents"), 12, "lang")
    merged = bits.groupBy(F.col("tag").alias("lang"), "part").agg(F.bitmap_or_agg("bits").alias("bits"))
    return merged.groupBy("lang").agg(F.sum(F.bitmap_count("bits")).alias("n"))


@register("agg_approx_distinct")
def op_approx(spark, d):
    once = superkmers.seen(derived.folded(spark, d, "documents"), 12, "lang")
    return once.groupBy(F.col("tag").alias("lang")).agg(F.approx_count_distinct("kmer", 0.02).alias("n"))


_CUBE = "SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY {0}(lang, source)"


@register("agg_cube", _CUBE.format("CUBE"))
def op_cube(spark, d):
    return _t(spark, d, "documents").cube("lang", "source").agg(_n().alias("n"), F.sum("n_chars").alias("chars"))


@register("agg_rollup", _CUBE.format("ROLLUP"))
def op_rollup(spark, d):
    return _t(spark, d, "documents").rollup("lang", "source").agg(_n().alias("n"), F.sum("n_chars").alias("chars"))


@register("agg_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def op_gsets(spark, d):
    return _t(spark, d, "documents").groupingSets([["lang"], ["source"], []], "lang", "source").agg(_n().alias("n"))


@register("agg_pivot_bases", "SELECT lang, " + ", ".join(f"CAST(sum(length(seq) - length(replace(seq, '{b}', ''))) AS BIGINT) AS {b}" for b in "ACGT") + f" FROM ({oracle.FOLD}) f GROUP BY lang")
def op_pivot(spark, d):
    letters = derived.folded(spark, d, "documents").select("lang", F.explode(F.split("seq", "")).alias("x")).filter("x <> ''")
    return letters.groupBy("lang").pivot("x", list("ACGT")).count()


@register("agg_minmax_by", f"SELECT p, arg_max(s, (cov, s)) AS s FROM ({_E}) e GROUP BY p")
def op_minby(spark, d):
    return _edges_ps(spark, d).groupBy("p").agg(F.max_by("s", F.struct("cov", "s")).alias("s"))


@register("agg_bitmap", f"SELECT p AS vertex, CAST(bit_or(CASE right(s, 1) WHEN 'A' THEN 1 WHEN 'C' THEN 2 WHEN 'G' THEN 4 ELSE 8 END) AS BIGINT) AS out_bits FROM ({_E}) e GROUP BY p")
def op_bitmap(spark, d):
    bit = F.lit(1).cast("long")
    for i, base in ((1, "C"), (2, "G"), (3, "T")):
        bit = F.when(F.col("s").endswith(base), F.lit(1 << i).cast("long")).otherwise(bit)
    return _edges_ps(spark, d).groupBy(F.col("p").alias("vertex")).agg(F.bit_or(bit).alias("out_bits"))


_RUNNING = "SELECT lang, doc_id, n_chars, CAST(sum(n_chars) OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto, CAST(sum(n_chars) OVER (PARTITION BY lang) AS BIGINT) AS total FROM documents"
_N50 = f"SELECT lang, max(CASE WHEN 2 * upto >= total THEN n_chars END) AS n50 FROM ({_RUNNING}) r GROUP BY lang"


def _running(spark, d) -> DataFrame:
    own = Window.partitionBy("lang")
    w = own.orderBy(F.col("n_chars").desc(), "doc_id").rowsBetween(Window.unboundedPreceding, 0)
    docs = _t(spark, d, "documents").select("lang", "doc_id", F.col("n_chars").cast("long").alias("n_chars"))
    return docs.withColumns({"upto": F.sum("n_chars").over(w), "total": F.sum("n_chars").over(own)})


@register("win_running_n50", _N50)
def op_running_n50(spark, d):
    """N50 of each language's texts by running lengths."""
    return _running(spark, d).groupBy("lang").agg(F.max(F.when(2 * F.col("upto") >= F.col("total"), F.col("n_chars"))).alias("n50"))


@register("udaf_n50", _N50)
def op_udaf_n50(spark, d):
    """The same in Python, on the counts of each length: they, not the texts, are what a group holds."""
    @F.pandas_udf("long")
    def n50(lengths: pd.Series, counts: pd.Series) -> int:
        by = (lengths * counts).groupby(lengths).sum().sort_index(ascending=False)
        upto = by.cumsum()
        return int(by.index[(2 * upto >= upto.iloc[-1]).to_numpy()][0])

    sizes = _t(spark, d, "documents").groupBy("lang", F.col("n_chars").cast("long").alias("size")).agg(_n().alias("n"))
    return sizes.groupBy("lang").agg(n50("size", "n").alias("n50"))


@register("agg_percentile", f"SELECT quantile_cont(cov, 0.25) AS q1, quantile_cont(cov, 0.5) AS q2, quantile_cont(cov, 0.75) AS q3 FROM ({_KC}) x")
def op_pct(spark, d):
    return _kc(spark, d).agg(*[F.percentile("cov", p).alias(n) for n, p in (("q1", 0.25), ("q2", 0.5), ("q3", 0.75))])


@register("agg_ordered_list", derived.EVENT_SQL)
def op_listagg(spark, d):
    return derived.event_reads(spark, d)


@register("win_rank_family", f"SELECT kmer, row_number() OVER w AS rn, rank() OVER (PARTITION BY substr(kmer, 1, 4) ORDER BY cov DESC) AS rk, dense_rank() OVER (PARTITION BY substr(kmer, 1, 4) ORDER BY cov DESC) AS dr, ntile(4) OVER w AS nt FROM ({_KC}) x WINDOW w AS (PARTITION BY substr(kmer, 1, 4) ORDER BY cov DESC, kmer)")
def op_win_rank(spark, d):
    w = Window.partitionBy(F.substring("kmer", 1, 4))
    a, b = w.orderBy(F.col("cov").desc(), "kmer"), w.orderBy(F.col("cov").desc())
    return _kc(spark, d).select("kmer", F.row_number().over(a).cast("long").alias("rn"), F.rank().over(b).cast("long").alias("rk"), F.dense_rank().over(b).cast("long").alias("dr"), F.ntile(4).over(a).cast("long").alias("nt"))


@register("win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_win_lag(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _t(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@register("win_running", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS nth FROM orders")
def op_win_running(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return _t(spark, d, "orders").select("o_orderkey", _n().over(w).alias("nth"))


@register("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def op_win_range(spark, d):
    w = Window.partitionBy("user_id").orderBy(F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01', ts)")).rangeBetween(-3_600_000_000, 0)
    return _t(spark, d, "events").select("event_id", _n().over(w).alias("n"))


@register("win_sliding_kmers", f"SELECT kmer, count(*) AS cov FROM ({oracle.kmers(derived.EVENT_SQL, 6)}) x GROUP BY kmer")
def op_win_kmers(spark, d):
    """Windows over one-letter rows: a frame of six rows."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-5, 0)
    rows = _t(spark, d, "events").select(F.array_join(F.collect_list(F.expr(derived.EVENT_LETTERS)).over(w), "").alias("kmer"))
    return rows.filter("length(kmer) = 6").groupBy("kmer").agg(_n().alias("cov"))


@register("sort_topk", f"SELECT kmer, cov FROM ({_KC}) x ORDER BY cov DESC, kmer LIMIT 20")
def op_topk(spark, d):
    return _kc(spark, d).orderBy(F.col("cov").desc(), "kmer").limit(20)


@register("topk_per_group", f"SELECT kmer, cov FROM (SELECT *, row_number() OVER (PARTITION BY substr(kmer, 1, 2) ORDER BY cov DESC, kmer) AS r FROM ({_KC}) x) y WHERE r <= 3")
def op_topk_group(spark, d):
    w = Window.partitionBy(F.substring("kmer", 1, 2)).orderBy(F.col("cov").desc(), "kmer")
    return _kc(spark, d).withColumn("r", F.row_number().over(w)).filter("r <= 3").drop("r")


@register("limit_offset", f"SELECT kmer, cov FROM ({_KC}) x ORDER BY cov DESC, kmer LIMIT 10 OFFSET 5")
def op_offset(spark, d):
    return _kc(spark, d).orderBy(F.col("cov").desc(), "kmer").offset(5).limit(10)


_SETS = {"union": "UNION", "intersect": "INTERSECT", "except": "EXCEPT", "intersect_all": "INTERSECT ALL", "except_all": "EXCEPT ALL"}


def _once(operator):
    """EXCEPT or INTERSECT by the form for ALL: with no row twice on its first side it gives none twice, and Spark runs it as one
    aggregation of both sides, where the distinct forms are joins that may broadcast a side."""
    return lambda a, b: operator(a.distinct(), b)


_FORMS = {"union": lambda a, b: a.union(b).distinct(), "intersect": _once(DataFrame.intersectAll), "except": _once(DataFrame.exceptAll), "intersect_all": DataFrame.intersectAll, "except_all": DataFrame.exceptAll}
for _name, _word in _SETS.items():
    register(f"set_{_name}", f"SELECT kmer FROM ({oracle.kmers(derived.fold_benchmark(oracle.G), 10)}) a {_word} SELECT kmer FROM ({oracle.kmers(derived.fold_conversations(oracle.G), 10)}) b")(
        lambda spark, d, f=_FORMS[_name], once="_all" not in _name: f(*(
            superkmers.seen(reads, 10).select("kmer") if once else graph_build.windows(reads, 10)
            for reads in (derived.folded(spark, d, t) for t in ("benchmark", "conversations"))
        ))
    )


@register("fn_string", f"SELECT kmer, reverse(translate(kmer, 'ACGT', 'TGCA')) AS rc, length(replace(replace(kmer, 'A', ''), 'T', '')) AS gc, upper(md5(kmer)) AS h FROM ({_KC}) x")
def op_fn_string(spark, d):
    gc = F.length(F.replace(F.replace("kmer", F.lit("A"), F.lit("")), F.lit("T"), F.lit("")))
    return _kc(spark, d).select("kmer", codec.revcomp("kmer").alias("rc"), gc.alias("gc"), F.upper(F.md5("kmer")).alias("h"))


@register("fn_bits", f"SELECT kmer, substr(kmer, 1, {K}) AS pre, substr(kmer, 2, {K}) AS suf, kmer AS again FROM ({_KC}) x")
def op_fn_bits(spark, d):
    packed = _kc(spark, d).select("kmer", codec.pack("kmer", K + 1).alias("c"))
    return packed.select("kmer", codec.unpack(codec.prefix("c"), K).alias("pre"), codec.unpack(codec.suffix("c", K), K).alias("suf"), codec.unpack("c", K + 1).alias("again"))


@register("fn_math", f"SELECT kmer, CAST(floor(log2(cov)) AS BIGINT) AS octave, cov % 7 AS m, greatest(cov, 10) AS g FROM ({_KC}) x")
def op_fn_math(spark, d):
    return _kc(spark, d).select("kmer", F.floor(F.log2("cov")).alias("octave"), (F.col("cov") % 7).alias("m"), F.greatest("cov", F.lit(10)).alias("g"))


@register("fn_array", "SELECT vec_id, list_sum(list_filter(embedding, lambda x: x > 0)) AS pos, len(list_filter(embedding, lambda x: x > 0)) AS n_pos FROM embeddings")
def op_fn_array(spark, d):
    pos = F.filter("embedding", lambda x: x > 0)
    e = _t(spark, d, "embeddings").select("vec_id", pos.alias("p"))
    return e.select("vec_id", F.aggregate("p", F.lit(0.0), lambda a, x: a + x).alias("pos"), F.size("p").cast("long").alias("n_pos"))


@register("fn_map", "SELECT user_id, string_agg(event_type || '=' || n, ',' ORDER BY event_type) AS counts FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) x GROUP BY user_id")
def op_fn_map(spark, d):
    per = _t(spark, d, "events").groupBy("user_id", "event_type").agg(_n().alias("n"))
    maps = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    pairs = F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.element_at("m", k).cast("string")))
    return maps.select("user_id", F.array_join(pairs, ",").alias("counts"))


@register("fn_json", "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY event_type")
def op_fn_json(spark, d):
    k = F.from_json("props", "k long")["k"]
    return _t(spark, d, "events").groupBy("event_type").agg(F.sum(k).alias("total"))


@register("fn_date", "SELECT date_trunc('day', ts) AS day, count(*) AS n, max(date_diff('day', TIMESTAMP '2020-01-01', ts)) AS age FROM events GROUP BY 1")
def op_fn_date(spark, d):
    e = _t(spark, d, "events")
    age = F.date_diff(F.to_date("ts"), F.to_date(F.lit("2020-01-01"))).cast("long")
    return e.groupBy(F.date_trunc("day", "ts").alias("day")).agg(_n().alias("n"), F.max(age).alias("age"))


@register("udtf_kmers", f"SELECT kmer, count(*) AS cov FROM ({oracle.kmers(derived.EMBEDDING_SQL, 8)}) x GROUP BY kmer")
def op_udtf(spark, d):
    from kmergraph.functions.sql import register_functions

    register_functions(spark)
    derived.embedding_reads(spark, d).createOrReplaceTempView("emb_reads")
    return spark.sql("SELECT kmer, count(*) AS cov FROM emb_reads, LATERAL kmers(seq, 8) GROUP BY kmer")


@register("sql_udf_revcomp", f"SELECT kmer, reverse(translate(kmer, 'ACGT', 'TGCA')) AS rc FROM ({_KC}) x")
def op_sql_udf(spark, d):
    from kmergraph.functions.sql import register_functions

    register_functions(spark)
    _kc(spark, d).createOrReplaceTempView("kc")
    return spark.sql("SELECT kmer, revcomp(kmer) AS rc FROM kc")


@register("udf_arrow_pack", f"SELECT DISTINCT kmer, kmer AS again FROM ({_KC}) x")
def op_arrow_pack(spark, d):
    from kmergraph.functions.sql import pack_bytes

    kc = _kc(spark, d).select("kmer", pack_bytes()("kmer").alias("b"))
    return kc.select("kmer", codec.unpack_long_seq("b", F.length("kmer")).alias("again"))


@register("pack_long_seq", f"SELECT DISTINCT seq, seq AS again FROM ({oracle.SHRED}) x")
def op_pack_long(spark, d):
    r = derived.shred_reads(spark, d).distinct().select("seq", codec.pack_long_seq("seq").alias("b"))
    return r.select("seq", codec.unpack_long_seq("b", F.length("seq")).alias("again"))


@register("source_fasta_roundtrip", f"SELECT seq, count(*) AS n FROM ({oracle.SHRED}) r WHERE length(seq) > 0 GROUP BY seq")
def op_fasta(spark, d):
    from kmergraph.sources import files

    return files.roundtrip(derived.shred_reads(spark, d), "fasta").groupBy("seq").agg(_n().alias("n"))


@register("source_fastq_roundtrip", f"SELECT seq, count(*) AS n FROM ({oracle.SHRED}) r WHERE length(seq) > 0 GROUP BY seq")
def op_fastq(spark, d):
    from kmergraph.sources import files

    return files.roundtrip(derived.shred_reads(spark, d), "fastq").groupBy("seq").agg(_n().alias("n"))


@register("source_edge_lines", "SELECT o_custkey AS src, count(*) AS n FROM orders GROUP BY o_custkey")
def op_edge_lines(spark, d):
    from kmergraph.sources import files

    e = files.edge_lines_roundtrip(_t(spark, d, "orders").select("o_custkey", "o_orderkey"))
    return e.groupBy("src").agg(_n().alias("n"))


@register("sink_bucketed", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def op_bucketed(spark, d):
    """Two tables dealt by the same key: the join and the aggregation read them without an exchange."""
    from kmergraph.sources import files

    c = files.bucketed(_t(spark, d, "customer").select("c_custkey"), "c_custkey", 8)
    o = files.bucketed(_t(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey"), "c_custkey", 8)
    return c.hint("merge").join(o.hint("merge"), "c_custkey", "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


def _stream(name):
    def run(spark, d):
        from kmergraph.streaming import events

        return getattr(events, name)(spark, d)

    return run


_WIN = "SELECT epoch_us(w) AS start_us, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL '1 hour', ts) AS w, event_type FROM events) x GROUP BY w, event_type"
register("stream_tumbling", _WIN)(_stream("tumbling"))
register(
    "stream_sliding",
    "SELECT epoch_us(time_bucket(INTERVAL '30 minutes', ts) - s * INTERVAL '30 minutes') AS start_us, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS s) q GROUP BY 1",
)(_stream("sliding"))
register(
    "stream_session",
    """WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
    SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM s GROUP BY user_id, k""",
)(_stream("session"))
register("stream_dedup", "SELECT user_id, event_type, count(*) AS n FROM (SELECT DISTINCT user_id, event_type, ts FROM events) x GROUP BY ALL")(_stream("dedup"))
register("stream_kmer_count", f"SELECT kmer, count(*) AS cov FROM ({oracle.kmers('SELECT unnest(string_split_regex(seq, ' + chr(39) + '[^ACGT]+' + chr(39) + ')) AS seq FROM (' + derived.EVENT_SQL + ') s1', 6)}) x GROUP BY kmer")(_stream("kmer_count"))
register("stream_kmers_stateful", f"SELECT kmer, count(*) AS cov FROM ({oracle.kmers(derived.EVENT_SQL, 6)}) x GROUP BY kmer")(_stream("stateful_kmers"))


def queries() -> dict[str, Query]:
    return {name: fn for name, (fn, _) in _found.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _found.items() if sql}
