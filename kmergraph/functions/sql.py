"""Functions for SQL users: reverse complement, packing, and a table function of windows."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def _windows_of(seq: str | None, width: int):
    if seq is not None:
        for i in range(len(seq) - width + 1):
            yield (seq[i : i + width],)


class Kmers:
    """Table function kmers(seq, width): one row a window."""

    def eval(self, seq: str, width: int):
        yield from _windows_of(seq, width)


def register_functions(spark: SparkSession) -> None:
    """Register revcomp, canonical, kmer_pack, kmer_unpack (SQL expressions) and kmers (a table function)."""
    spark.udtf.register("kmers", F.udtf(Kmers, returnType="kmer: string"))
    made = {
        "revcomp(s STRING) RETURNS STRING": "reverse(translate(s, 'ACGT', 'TGCA'))",
        "canonical(s STRING) RETURNS STRING": "least(s, reverse(translate(s, 'ACGT', 'TGCA')))",
        "kmer_pack(s STRING) RETURNS BIGINT": "CAST(conv(translate(s, 'ACGT', '0123'), 4, 10) AS BIGINT)",
        "kmer_unpack(c BIGINT, k INT) RETURNS STRING": "translate(lpad(conv(CAST(c AS STRING), 10, 4), k, '0'), '0123', 'ACGT')",
    }
    for head, body in made.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")


def pack_bytes():
    """An Arrow-batched UDF that packs sequences four letters a byte; the vector form of ``codec.pack_long_seq``."""
    table = np.zeros(256, np.uint8)
    table[list(b"ACGT")] = range(4)

    @F.pandas_udf("binary")
    def pack(seqs: pd.Series) -> pd.Series:
        def one(s: str) -> bytes:
            codes = table[np.frombuffer((s + "A" * (-len(s) % 4)).encode(), np.uint8)].reshape(-1, 4)
            return (codes[:, 0] << 6 | codes[:, 1] << 4 | codes[:, 2] << 2 | codes[:, 3]).astype(np.uint8).tobytes()

        return seqs.map(one, na_action="ignore")

    return pack
