"""Reads derived from the given tables, as SQL that Spark and DuckDB both run.

Each function returns a SELECT; ``g`` is the extra argument that DuckDB's ``regexp_replace`` needs to replace all.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_HEX, _FOLD = "0123456789abcdef", "ACGT" * 4
_AZ, _CYCLE = "abcdefghijklmnopqrstuvwxyz", ("ACGT" * 7)[:26]
TABLES = (
    "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
).split()


def shift(letter: str) -> str:
    """The substitution that stands for errors and variants."""
    return f"translate({letter}, 'ACGT', 'CGTA')"


def _block(name: str) -> str:
    return f"translate(md5({name}), '{_HEX}', '{_FOLD}')"


def genome() -> str:
    """(k, block, variant): 32 bases a part key; repeats at keys % 97 = 5, a variant base at keys % 101 = 50."""
    plain = f"CASE WHEN p_partkey % 97 = 5 THEN {_block(chr(39) + 'rep' + chr(39))} ELSE {_block('concat_ws(' + chr(39) * 2 + ', ' + chr(39) + 'p' + chr(39) + ', CAST(p_partkey AS VARCHAR(20)))')} END"
    variant = f"CASE WHEN k % 101 = 50 THEN concat_ws('', substr(block, 1, 15), {shift('substr(block, 16, 1)')}, substr(block, 17)) ELSE block END"
    return f"SELECT k, block, {variant} AS variant FROM (SELECT p_partkey AS k, {plain} AS block FROM part) b0"


def shred() -> str:
    """(seq): one read a line item, from four blocks of the genome, some with an error."""
    return f"""
    SELECT CASE WHEN (o * 7 + n) % 50 = 0 AND length(seq) > 0
      THEN concat_ws('', substr(seq, 1, CAST(o % length(seq) AS INT)),
        {shift("substr(seq, CAST(o % length(seq) AS INT) + 1, 1)")}, substr(seq, CAST(o % length(seq) AS INT) + 2))
      ELSE seq END AS seq
    FROM (
      SELECT l_orderkey AS o, l_linenumber AS n, substr(
        CASE WHEN l_returnflag = 'A' AND l_discount < 0.03
          THEN concat_ws('', g0.variant, g1.variant, g2.variant, g3.variant)
          ELSE concat_ws('', g0.block, g1.block, g2.block, g3.block) END,
        CAST(1 + (l_linenumber * 3 + l_suppkey) % 32 AS INT), CAST(50 + l_quantity AS INT)) AS seq
      FROM lineitem
      JOIN ({genome()}) g0 ON g0.k = l_partkey
      LEFT JOIN ({genome()}) g1 ON g1.k = l_partkey + 1
      LEFT JOIN ({genome()}) g2 ON g2.k = l_partkey + 2
      LEFT JOIN ({genome()}) g3 ON g3.k = l_partkey + 3) r0"""


def shred_two_strands() -> str:
    """(seq): as :func:`shred`, with the reads of open line items from the other strand."""
    inner = shred().replace("SELECT CASE WHEN (o * 7", "SELECT st, CASE WHEN (o * 7", 1).replace(
        "SELECT l_orderkey AS o,", "SELECT l_linestatus AS st, l_orderkey AS o,", 1
    )
    return f"SELECT CASE WHEN st = 'O' THEN reverse(translate(seq, 'ACGT', 'TGCA')) ELSE seq END AS seq FROM ({inner}) r1"


def shred_joined(shredded: str) -> str:
    """:func:`shred` or :func:`shred_two_strands` for Spark: a block meets the three after it among the parts, so line
    items take one join, by a merge: reads of one part stay together, and counting combines their windows."""
    head, _ = shredded.split("FROM lineitem", 1)
    tail = shredded[shredded.rindex(") r0") :]
    for kind in ("variant", "block"):
        head = head.replace(f"concat_ws('', g0.{kind}, g1.{kind}, g2.{kind}, g3.{kind})", f"{kind}s")
    head = head.replace("substr(\n        CASE", "substr(\n        CASE")
    after = " ".join(f"LEFT JOIN genome g{i} ON g{i}.k = g0.k + {i}" for i in (1, 2, 3))
    four = (
        "SELECT k, blocks, nullif(variants, blocks) AS other FROM (SELECT g0.k, concat_ws('', g0.block, g1.block, g2.block, g3.block) AS blocks, "
        f"concat_ws('', g0.variant, g1.variant, g2.variant, g3.variant) AS variants FROM genome g0 {after}) a"
    )
    at = head.rindex("SELECT l_")
    head = f"{head[:at]}SELECT /*+ MERGE(lineitem, four) */ {head[at + 7 :]}".replace("THEN variants", "THEN coalesce(other, blocks)")
    return f"WITH genome AS ({genome()}), four AS ({four}) {head} FROM lineitem JOIN four ON k = l_partkey{tail}"


def fold(text: str, table: str, extra: str = "", g: str = "") -> str:
    """Letters of a text, folded to the four bases: (seq[, extra])."""
    return f"SELECT translate(regexp_replace(lower({text}), '[^a-z]', ''{g}), '{_AZ}', '{_CYCLE}') AS seq{extra} FROM {table}"


def fold_documents(g: str = "") -> str:
    return fold("text", "documents", ", doc_id, lang, source", g)


def fold_conversations(g: str = "") -> str:
    return fold("text", "conversations", ", conv_id, role", g)


def fold_benchmark(g: str = "") -> str:
    return fold("text", "benchmark", ", item_id", g)


def fold_pages(g: str = "") -> str:
    return fold(f"regexp_replace(html, '<[^>]*>', ' '{g})", "pages", ", page_id", g)


def views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    for name in names or TABLES:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)


def read_sql(spark: SparkSession, sf_dir: str, sql: str, *names: str) -> DataFrame:
    views(spark, sf_dir, *names)
    return spark.sql(sql)


def shred_reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_sql(spark, sf_dir, shred_joined(shred()), "part", "lineitem")


def shred_reads_two_strands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_sql(spark, sf_dir, shred_joined(shred_two_strands()), "part", "lineitem")


def genome_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_sql(spark, sf_dir, genome(), "part")


def folded(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    sql = {"documents": fold_documents, "conversations": fold_conversations, "benchmark": fold_benchmark, "pages": fold_pages}[table]()
    return read_sql(spark, sf_dir, sql, table)


EVENT_LETTERS = "CASE event_type WHEN 'view' THEN 'A' WHEN 'click' THEN 'C' WHEN 'signup' THEN 'G' WHEN 'purchase' THEN 'T' ELSE 'N' END"


def event_reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(read_id, seq): each user's events as letters in time order; errors (N) split reads when cleaned."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    letter = F.expr(EVENT_LETTERS)
    turns = F.array_sort(F.collect_list(F.struct("ts", "event_id", letter.alias("x"))))
    return events.groupBy("user_id").agg(turns.alias("t")).select(
        F.col("user_id").alias("read_id"), F.array_join("t.x", "").alias("seq")
    )


EVENT_SQL = f"SELECT user_id AS read_id, string_agg({EVENT_LETTERS}, '' ORDER BY ts, event_id) AS seq FROM events GROUP BY user_id"


def order_reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(read_id, seq): each customer's orders by date, priority 1-4 as a base, 5 splits."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    letter = F.translate(F.substring("o_orderpriority", 1, 1), "12345", "ACGTN")
    turns = F.array_sort(F.collect_list(F.struct("o_orderdate", "o_orderkey", letter.alias("x"))))
    return orders.groupBy("o_custkey").agg(turns.alias("t")).select(
        F.col("o_custkey").alias("read_id"), F.array_join("t.x", "").alias("seq")
    )


ORDER_SQL = (
    "SELECT o_custkey AS read_id, string_agg(translate(substr(o_orderpriority, 1, 1), '12345', 'ACGTN'), '' "
    "ORDER BY o_orderdate, o_orderkey) AS seq FROM orders GROUP BY o_custkey"
)


def embedding_reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(read_id, seq): the signs of dimensions 2i and 2i+1 as one base, 32 bases a vector."""
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    sign = lambda i: F.when(F.get("embedding", i) >= 0, 1).otherwise(0)
    bases = F.transform(F.sequence(F.lit(0), F.lit(31)), lambda i: F.substring(F.lit("ACGT"), 2 * sign(2 * i) + sign(2 * i + 1) + 1, F.lit(1)))
    return vectors.select(F.col("vec_id").alias("read_id"), F.array_join(bases, "").alias("seq"))


EMBEDDING_SQL = (
    "SELECT vec_id AS read_id, list_aggregate(list_transform(range(0, 32), lambda i: substr('ACGT', "
    "1 + 2 * CAST(embedding[2 * i + 1] >= 0 AS INT) + CAST(embedding[2 * i + 2] >= 0 AS INT), 1)), 'string_agg', '') AS seq FROM embeddings"
)
