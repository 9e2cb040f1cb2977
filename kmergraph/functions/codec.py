"""Packed sequence ids as JVM expressions: two bits a base, A=00 C=01 G=10 T=11, so code order is text order.

k-mers up to k = 31 are non-negative longs; a 32-mer takes all 64 bits and may be negative; longer ones are a
struct of longs (:func:`pack_wide`) or plain strings. The top bits are flags: both set marks "no neighbour on that
side", the first alone marks a contig id.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LETTERS, DIGITS, COMPLEMENT = "ACGT", "0123", "TGCA"
CONTIG_BIT = -(1 << 63)
DEAD_END = -(1 << 62)  # both top bits


def _c(col) -> Column:
    return F.col(col) if isinstance(col, str) else col


def pack(seq, k: int) -> Column:
    """Long code of a k-letter sequence, k <= 32."""
    s = F.translate(_c(seq), LETTERS, DIGITS)
    if k <= 31:
        return F.conv(s, 4, 10).cast("long")
    if k > 32:
        raise ValueError("use pack_wide beyond 32 letters")
    high = F.conv(F.substring(s, 1, k - 16), 4, 10).cast("long")
    low = F.conv(F.substring(s, k - 15, 16), 4, 10).cast("long")
    return F.shiftleft(high, 32).bitwiseOR(low)


def unpack(code, k: int) -> Column:
    """Sequence of a long code."""
    code = _c(code)
    if k > 31:
        low = code.bitwiseAND(F.lit(0xFFFFFFFF))
        return F.concat(unpack(F.shiftrightunsigned(code, 32), k - 16), unpack(low, 16))
    return F.translate(F.lpad(F.conv(code.cast("string"), 10, 4), k, "0"), DIGITS, LETTERS)


def pack_wide(seq, k: int) -> Column:
    """Struct (hi, lo) of a sequence of 32 < k <= 62 letters; compares as the sequence does."""
    s = _c(seq)
    return F.struct(pack(F.substring(s, 1, k - 31), k - 31).alias("hi"), pack(F.substring(s, k - 30, 31), 31).alias("lo"))


def unpack_wide(code, k: int) -> Column:
    code = _c(code)
    return F.concat(unpack(code["hi"], k - 31), unpack(code["lo"], 31))


def prefix(code) -> Column:
    """The code without its last letter."""
    return F.shiftrightunsigned(_c(code), 2)


def suffix(code, k: int) -> Column:
    """The last k letters of a code."""
    return _c(code).bitwiseAND(F.lit((1 << (2 * k)) - 1))


def last_base(code) -> Column:
    return _c(code).bitwiseAND(F.lit(3)).cast("int")


def first_base(code, k: int) -> Column:
    return F.shiftrightunsigned(_c(code), 2 * (k - 1)).bitwiseAND(F.lit(3)).cast("int")


def base_at(code, k: int, i: int) -> Column:
    """The i-th letter's two bits, from 0."""
    return F.shiftrightunsigned(_c(code), 2 * (k - 1 - i)).bitwiseAND(F.lit(3)).cast("int")


def revcomp(seq) -> Column:
    """Reverse complement of a sequence."""
    return F.reverse(F.translate(_c(seq), LETTERS, COMPLEMENT))


def canonical(seq) -> Column:
    """The smaller of a sequence and its reverse complement."""
    return F.least(_c(seq), revcomp(seq))


def mark_dead_end(code) -> Column:
    return _c(code).bitwiseOR(F.lit(DEAD_END))


def is_dead_end(code) -> Column:
    return _c(code).bitwiseAND(F.lit(DEAD_END)) == F.lit(DEAD_END)


def contig_id_min(least_member) -> Column:
    """Contig id from the smallest k-mer in it: stable under retries, no two contigs share a k-mer."""
    return _c(least_member).bitwiseOR(F.lit(CONTIG_BIT))


def contig_id_worker(df: DataFrame, name: str = "contig_id") -> DataFrame:
    """The variant by worker and counter; not stable when a task runs again."""
    return df.withColumn(name, F.monotonically_increasing_id().bitwiseOR(F.lit(CONTIG_BIT)))


def is_contig(code) -> Column:
    return _c(code) < 0


def pack_long_seq(seq) -> Column:
    """A sequence of any length as bytes, four letters a byte (hex digits hold two letters); pad with A, keep the length."""
    s = _c(seq)
    padded = F.rpad(s, F.ceil(F.length(s) / 4).cast("int") * 4, "A")
    pairs = F.transform(
        F.sequence(F.lit(1), F.greatest(F.length(padded), F.lit(1)), F.lit(2)),
        lambda i: F.conv(F.translate(F.substring(padded, i, F.lit(2)), LETTERS, DIGITS), 4, 16),
    )
    return F.when(F.length(s) > 0, F.unhex(F.array_join(pairs, ""))).otherwise(F.lit(b""))


def unpack_long_seq(packed, length) -> Column:
    digits = F.hex(_c(packed))
    letters = F.transform(
        F.sequence(F.lit(1), F.greatest(F.length(digits), F.lit(1))),
        lambda i: F.lpad(F.conv(F.substring(digits, i, F.lit(1)), 16, 4), 2, "0"),
    )
    text = F.translate(F.array_join(letters, ""), DIGITS, LETTERS)
    return F.when(_c(length) > 0, F.substring(text, F.lit(1), _c(length).cast("int"))).otherwise(F.lit(""))


def neighbours(vid, in_bits, out_bits, k: int) -> Column:
    """Neighbour ids, as (out, base, id) structs, from the two four-bit maps of a k-mer."""
    vid, in_bits, out_bits = _c(vid), _c(in_bits), _c(out_bits)
    slots = F.sequence(F.lit(0), F.lit(7))
    bits = F.shiftleft(out_bits.cast("int"), 4).bitwiseOR(in_bits.cast("int"))
    used = F.filter(slots, lambda i: F.getbit(bits, i) == 1)
    out_of = lambda b: F.shiftleft(suffix(vid, k - 1), 2).bitwiseOR(b.cast("long"))
    into = lambda b: prefix(vid).bitwiseOR(b.cast("long") * F.lit(1 << (2 * (k - 1))))
    return F.transform(
        used,
        lambda i: F.struct(
            (i >= 4).alias("out"), (i % 4).alias("base"), F.when(i >= 4, out_of(i - 4)).otherwise(into(i)).alias("id")
        ),
    )
