"""Reads and edges in text files: FASTA, FASTQ, one sequence a line, one edge a line; Parquet with buckets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kmergraph.storage import new_path


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    """(seq): one sequence a line."""
    return spark.read.text(path).select(F.col("value").alias("seq")).filter("seq <> ''")


def read_fasta(spark: SparkSession, path: str) -> DataFrame:
    """(name, seq): records start with '>' and may have many sequence lines; files are split between records."""
    records = spark.read.option("lineSep", "\n>").text(path).select(F.regexp_replace("value", "^>", "").alias("r"))
    name = F.substring_index("r", "\n", 1)
    body = F.when(F.instr("r", "\n") > 0, F.substring("r", F.instr("r", "\n") + 1, F.length("r"))).otherwise("")
    seq = F.upper(F.translate(body, "\r\n ", ""))
    return records.select(F.trim(name).alias("name"), seq.alias("seq")).filter("seq <> ''")


def read_fastq(spark: SparkSession, path: str) -> DataFrame:
    """(name, seq, qual): records of four lines, told apart by line numbers, since a quality may begin with '@' or '+'.

    A line's number is its place in its split plus the lines of the file's splits before, of which only counts are summed.
    """
    line = spark.read.text(path).select(
        "value", F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("split"), F.monotonically_increasing_id().alias("i")
    )
    before = Window.partitionBy("file").orderBy("split").rowsBetween(Window.unboundedPreceding, -1)
    splits = line.groupBy("file", "split").agg(F.min("i").alias("first"), F.count(F.lit(1)).alias("n"))
    starts = splits.select("file", "split", (F.coalesce(F.sum("n").over(before), F.lit(0)) - F.col("first")).alias("shift"))
    placed = line.join(starts, ["file", "split"]).withColumn("at", F.col("i") + F.col("shift"))
    part = lambda k: F.max(F.when(F.col("at") % 4 == k, F.col("value")))
    record = placed.groupBy("file", F.floor(F.col("at") / 4).alias("record")).agg(*[part(k).alias(f"l{k}") for k in range(4)])
    return record.filter("l0 LIKE '@%' AND l2 LIKE '+%'").select(F.substring("l0", 2, 1 << 30).alias("name"), F.upper("l1").alias("seq"), F.col("l3").alias("qual"))


def write_fasta(seqs: DataFrame, path: str, name: str = "name", seq: str = "seq") -> None:
    seqs.select(F.concat(F.lit(">"), F.col(name).cast("string"), F.lit("\n"), F.col(seq))).write.text(path)


def write_fastq(seqs: DataFrame, path: str, name: str = "name", seq: str = "seq") -> None:
    """Sequences with a constant quality, which begins with '@' as qualities may."""
    qual = F.rpad(F.lit("@"), F.length(seq), F.lit("I"))
    seqs.select(F.concat(F.lit("@"), F.col(name).cast("string"), F.lit("\n"), F.col(seq), F.lit("\n+\n"), qual)).write.text(path)


def write_edges(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws("\t", *edges.columns)).write.text(path)


def read_edges(spark: SparkSession, path: str) -> DataFrame:
    """(src, dst) of tab-separated edge lines."""
    return spark.read.schema("src long, dst long").option("sep", "\t").csv(path)


def write_bucketed(df: DataFrame, table: str, key: str, n: int, path: str | None = None) -> None:
    """A table dealt and sorted by key, so that joins on it need no exchange; its files are in ``path`` if given."""
    out = df.write.bucketBy(n, key).sortBy(key).mode("overwrite")
    (out.option("path", path) if path else out).saveAsTable(table)


def bucketed(df: DataFrame, key: str, n: int) -> DataFrame:
    """``df`` written to the shared folder as a bucketed table, and read back."""
    path = new_path(df.sparkSession)
    table = f"bucketed_{path.rsplit('/', 1)[-1]}"
    write_bucketed(df, table, key, n, path)
    return df.sparkSession.table(table)


def roundtrip(reads: DataFrame, kind: str) -> DataFrame:
    """Reads written to the shared folder as text and read back."""
    path = new_path(reads.sparkSession)
    named = reads.filter("length(seq) > 0").withColumn("name", F.monotonically_increasing_id())
    (write_fasta if kind == "fasta" else write_fastq)(named, path)
    return (read_fasta if kind == "fasta" else read_fastq)(reads.sparkSession, path)


def edge_lines_roundtrip(edges: DataFrame) -> DataFrame:
    path = new_path(edges.sparkSession)
    write_edges(edges, path)
    return read_edges(edges.sparkSession, path)
