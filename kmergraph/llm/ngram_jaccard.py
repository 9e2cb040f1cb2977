"""N-gram Jaccard join by a token-group matrix, exact at any threshold.

1. Documents become sets of hashed word shingles; equal sets are one class, read from its smallest id.
2. Reach: two sets of similarity ``t`` or more differ in at most k = floor(2u(1-t)/(1+t)) shingles, u bounding both
   sizes, so when shingles are dealt by hash into k + 1 parts, one part at least is equal. Each set emits the hashes
   of its parts for its size class and the next; a set that shares too few of them with others has no link at all.
   No shared line makes two documents share a whole part, so frequent lines do not multiply what is reached.
3. Partition: sets that share a band of minimum hashes are verified against the band's first set; the components of
   these links are the groups. Bands miss links, so groups are no answer yet.
4. Matrix: each group's token union is stored as a row of bits; tokens are hashed to ``64 * LONGS`` columns, those of large
   sets by a share that goes with the set's size, so a row's size is fixed. A set's tokens that are missing there are
   missing from every member, so the bound never drops a link. A set asks groups other than its own that it reaches
   by a part, and only qualifying groups are opened. First the group of the most central set of each part is asked and
   that set opened, which joins groups at few links a set; then groups still apart are asked by sets with so many tokens
   in other groups that a link is possible, and qualifying ones are opened: every member that other groups reach is
   verified, one for all that have the same tokens of those that other groups have. Every link between groups is found here, so the components are those of the full join.

Links are verified by exact overlaps; nothing is capped. ``join(..., found=dict)`` counts the links of each step.

Defined results: null text or no words gives the empty set, linked with nothing; texts with fewer words than a shingle have
their whole word sequence as one; rows with a null id are not compared and have a null component; rows that repeat an
id are one node; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from kmergraph.llm import hashing
from kmergraph.llm.common import load
from kmergraph.llm.hashing import mix as _mix
from kmergraph.operators.components import components
from kmergraph.storage import materialize, release, sweep_shuffles

WIDTH, PERCENT = 3, 90
#: Bands of minimum hashes that partition sets into groups, and the minima a band joins.
BANDS, BAND_ROWS = 4, 3
#: Longs of bits in a row of the matrix: tokens are hashed to 64 columns a long.
LONGS = 32
#: Signatures (longs) that are broadcast at most; more are joined by an exchange. A bitmap lets few rows pass to either join.
BROADCAST_ROWS = 1 << 17


def shingles(texts: list[bytes], width: int) -> Iterator[np.ndarray]:
    """The distinct shingle codes of each text, sorted."""
    for step in hashing.steps(texts):
        here = [t.translate(hashing.LOWER) for t in texts[step]]
        text_no, words = hashing.words_of_texts(here)
        bounds = np.searchsorted(text_no, np.arange(len(here) + 1)).tolist()
        codes = hashing.chained(words, width) if len(words) >= width else words[:0]
        for first, past in zip(bounds, bounds[1:], strict=False):
            n = past - first
            if n >= width:
                yield np.unique(codes[first : past - width + 1])
            elif n:
                # a whole text shorter than a shingle: chained from its length on, so no shingle equals it
                yield hashing.chained(np.concatenate([np.array([n], np.uint64), words[first:past]]), n + 1)
            else:
                yield words[:0]


def bands(tokens: np.ndarray) -> np.ndarray:
    """Codes of the bands of minimum hashes of a set."""
    seeds = (np.arange(BANDS * BAND_ROWS, dtype=np.uint64) + np.uint64(1)) * np.uint64(0xA0761D6478BD642F)
    least = np.array([_mix(tokens ^ s).min() for s in seeds]).reshape(BANDS, BAND_ROWS)
    codes = np.arange(BANDS, dtype=np.uint64)
    for i in range(BAND_ROWS):
        codes = _mix(codes * np.uint64(0x9E3779B97F4A7C15) + least[:, i])
    return codes


class Classes:
    """Size classes: the sizes of two similar sets are in one class or in neighbouring ones."""

    def __init__(self, percent: int):
        self.percent, self.bounds = percent, [1]

    def of(self, n: int) -> int:
        while self.bounds[-1] < n:
            self.bounds.append(max(self.bounds[-1] + 1, self.bounds[-1] * 100 // self.percent))
        return int(np.searchsorted(self.bounds, n))

    def parts(self, level: int) -> tuple[int, int]:
        """Number of parts of a level, and how many of them may be empty without counting as a match.

        ``spare`` parts more than differences can touch: if all untouched parts are empty, both sets have more than
        ``spare`` empty ones, and only such sets emit their empty parts.
        """
        while len(self.bounds) <= level:
            self.of(self.bounds[-1] + 1)
        needed = 2 * self.bounds[level] * (100 - self.percent) // (100 + self.percent) + 1
        spare = int(2 * needed * math.exp(-self.bounds[level - 1] / needed) + 0.5) if level else 0
        return needed + spare, spare

    def signatures(self, tokens: np.ndarray) -> np.ndarray:
        level, mixed = self.of(len(tokens)), _mix(tokens + np.uint64(1))
        found = []
        for at in (level, level + 1):
            n, spare = self.parts(at)
            place = ((tokens >> np.uint64(17)) % np.uint64(n)).astype(np.int64)
            sums = np.zeros(n, np.uint64)
            np.add.at(sums, place, mixed)
            codes = _mix(sums + _mix(np.arange(n, dtype=np.uint64) + np.uint64(at << 32)))
            codes = codes & ~np.uint64(255) | np.uint64(at & 255)  # the last byte tells the level
            full = np.bincount(place, minlength=n) > 0
            found.append(codes if n - full.sum() > spare else codes[full])
        return np.concatenate(found)


    def needs(self, n: int) -> tuple[int, int, int]:
        """(level, low, high): how many parts a similar set of the class below (at ``level``) or of this class and the
        next (at ``level + 1``) must have in common with one of size n, by the differences they can have at most."""
        level = self.of(n)
        differ = lambda m: (100 - self.percent) * (n + m) // (100 + self.percent)
        counts = [self.parts(at)[0] - self.parts(at)[1] for at in (level, level + 1)]
        low = counts[0] - differ(self.bounds[level - 1]) if level else 1 << 30
        return level, max(1, low), max(1, counts[1] - differ(min(self.bounds[level + 1], n * 100 // self.percent)))


def bits(tokens: np.ndarray) -> tuple[int, np.ndarray]:
    """The set's rate, and its tokens as bits at the rate below, its own and the next: at a rate r, tokens whose code ends
    in r zeros are kept, so that larger sets fill as many bits as smaller ones. Similar sets have rates next to each other."""
    rate = ((len(tokens) - 1) // (32 * LONGS)).bit_length()
    rows = np.zeros((3, 64 * LONGS), bool)
    for i, r in enumerate((rate - 1, rate, rate + 1)):
        if r >= 0:
            kept = tokens[tokens & np.uint64((1 << r) - 1) == 0]
            rows[i, (kept >> np.uint64(40)) % np.uint64(64 * LONGS)] = True
    return rate, np.packbits(rows).view(np.int64)


def token_sets(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n, digest, level, low, high, signatures) of every document; see :class:`Classes`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classes = Classes(percent)
        none = np.empty(0, np.uint64)
        for part, texts in hashing.documents(batches):
            rows, signatures = [], []
            for tokens in shingles(texts, width):
                if len(tokens):
                    digest = hashlib.blake2b(tokens.tobytes(), digest_size=16).digest()
                    rows.append((len(tokens), digest, *classes.needs(len(tokens))))
                    signatures.append(classes.signatures(tokens))
                else:
                    rows.append((0, None, 0, 0, 0))
                    signatures.append(none)
            offsets = np.cumsum([0, *map(len, signatures)], dtype=np.int32)
            lists = pa.ListArray.from_arrays(offsets, np.concatenate(signatures).view(np.int64))
            kinds = (pa.int64(), pa.binary(), pa.int32(), pa.int32(), pa.int32())
            columns = [pa.array(c, kind) for c, kind in zip(zip(*rows, strict=True), kinds, strict=True)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), *columns, lists], names)

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    schema = "doc_id long, n long, digest binary, level int, low int, high int, signatures array<long>"
    names = [c.split()[0] for c in schema.split(", ")]
    return slim.mapInArrow(run, schema)


def _likely(rows: DataFrame, wanted: DataFrame, key: str) -> DataFrame:
    """``rows`` without most of those whose ``key`` is not in ``wanted``; none of the others is lost.

    Hashed keys mark bits of blocks of a bitmap (16 bits a wanted row at least) that is broadcast, so few texts travel
    to a join with keys of any number.
    """
    n = F.lit(1 << max(15, (16 * wanted.count()).bit_length()))
    place = F.pmod(F.xxhash64(key), n)
    block, at = F.shiftright(place, 15).alias("block"), place.bitwiseAND(F.lit(32767)).alias("at")
    marks = wanted.select(block, at).groupBy("block").agg(F.bitmap_construct_agg("at").alias("marks"))
    byte = F.ascii(F.decode(F.substring("marks", F.shiftright("at", 3).cast("int") + 1, F.lit(1)), "ISO-8859-1"))
    marked = rows.select("*", block, at).join(F.broadcast(marks), "block")
    return marked.filter(byte.bitwiseAND(F.expr("shiftleft(1, cast(at & 7 as int))")) != 0).select(*rows.columns)


def _tokens_of(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(id, n, tokens, bands, rate, bits) of the wanted classes, from the whole texts of their first documents."""
    firsts = materialize(wanted.select("first", "id", "digest"))
    texts = _likely(docs.select(F.col("doc_id").cast("long").alias("first"), "text"), firsts, "first").join(firsts, "first")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for i, tokens, digest in zip(pdf["id"], shingles([hashing.utf8(t) for t in pdf["text"]], width), pdf["digest"], strict=True):
                # a first id may have other texts too
                if hashlib.blake2b(tokens.tobytes(), digest_size=16).digest() == bytes(digest):
                    rows.append((i, len(tokens), tokens.view(np.int64), bands(tokens).view(np.int64), *bits(tokens)))
            yield pd.DataFrame(rows, columns=["id", "n", "tokens", "bands", "rate", "bits"])

    return texts.mapInPandas(run, "id long, n long, tokens array<long>, bands array<long>, rate int, bits array<long>").dropDuplicates(["id"])


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (src, dst) whose sets are similar enough."""
    a = sets.select(F.col("id").alias("src"), F.col("n").alias("n_src"), F.col("tokens").alias("t_src"))
    b = sets.select(F.col("id").alias("dst"), F.col("n").alias("n_dst"), F.col("tokens").alias("t_dst"))
    fits = pairs.join(a, "src").join(b, "dst").filter(
        (100 * F.least("n_src", "n_dst") >= percent * F.greatest("n_src", "n_dst"))
    )
    common = F.size(F.array_intersect("t_src", "t_dst"))
    counted = fits.select("src", "dst", "n_src", "n_dst", common.alias("common"))
    return counted.filter(100 * F.col("common") >= percent * (F.col("n_src") + F.col("n_dst") - F.col("common"))).select("src", "dst")


def _shared(own: DataFrame, needs: DataFrame) -> DataFrame:
    """(signature, id): the signatures that several sets have, of sets that share enough of them to have a link.

    Counted before the join, so a signature that many sets have is one row of the smaller side.
    """
    rows = own.select(F.explode("signatures").alias("signature"), "id")
    ends = rows.groupBy("signature").agg(F.min("id").alias("a"), F.max("id").alias("b"))
    met = materialize(ends.filter("a < b").select("signature"))
    sweep_shuffles(own.sparkSession)
    # the bitmap goes before the join at every size, so that what passes it grows with the input
    passed = _likely(rows, met, "signature")
    known = passed.join(F.broadcast(met) if met.count() <= BROADCAST_ROWS else met, "signature")
    shared = materialize(known.select("signature", "id").distinct())
    release(met)
    sweep_shuffles(own.sparkSession)
    for _ in range(2):
        # a set that shares fewer parts, with anyone, than a similar set would share with it; dropping sets empties
        # parts, so the test is done twice: it is exact however often it is done
        level = F.col("signature").bitwiseAND(F.lit(255))
        counted = shared.join(needs, "id").groupBy("id", "low", "high").agg(
            F.count_if(level == F.col("level") % 256).alias("at_low"), F.count_if(level == (F.col("level") + 1) % 256).alias("at_high")
        )
        kept = shared.join(counted.filter("at_low >= low OR at_high >= high").select("id"), "id", "left_semi")
        several = kept.groupBy("signature").agg(F.count(F.lit(1)).alias("m")).filter("m > 1").select("signature")
        last, shared = shared, materialize(kept.join(several, "signature"))
        release(last)
    return shared


def _hopeful(sets: DataFrame, groups: DataFrame, percent: int) -> DataFrame:
    """(id) of the sets with so many tokens in other groups that a set there may be similar.

    A similar set holds ``percent`` of this set's tokens, so it is at least as large as the smallest holder of that many
    of them. Two sets of one link pass together. Sets that go take tokens with them, so the test is repeated.

    Sets of a group that have the same tokens of those that other groups have, and the same size, are as similar to any
    set of another group: one of them stands for all.
    """
    rows = sets.join(groups, "id").select("id", "n", "g", F.explode("tokens").alias("token"))
    needed = F.ceil(percent * F.col("n") / 100).cast("int")
    for _ in range(2):
        ends = rows.groupBy("token").agg(F.min("g").alias("a"), F.max("g").alias("b"), F.min("n").alias("least"))
        met = rows.join(ends.filter("a < b").select("token", "least"), "token").groupBy("id", "n", "g")
        outside = [F.bit_xor(F.xxhash64("token", F.lit(seed))).alias(f"outside{seed}") for seed in range(2)]
        sized = met.agg(F.sort_array(F.collect_list("least")).alias("sizes"), *outside).filter(F.size("sizes") >= needed)
        partner = F.greatest(needed, F.get("sizes", needed - 1))
        kept = materialize(sized.filter((100 + percent) * F.size("sizes") >= percent * (F.col("n") + partner)).drop("sizes"))
        rows = rows.join(kept, "id", "left_semi")
    return materialize(kept.groupBy("g", "n", "outside0", "outside1").agg(F.min("id").alias("id")).select("id"))


def _partition(sets: DataFrame, percent: int) -> DataFrame:
    """Verified links (src, dst) between sets and the first set of each of their bands."""
    of_band = sets.select("id", F.explode("bands").alias("band"))
    pivots = of_band.groupBy("band").agg(F.min("id").alias("dst"), F.max("id").alias("last")).filter("dst < last").select("band", "dst")
    stars = of_band.join(pivots, "band").filter("id <> dst").select(F.col("id").alias("src"), "dst").distinct()
    return materialize(_verified(stars, sets, percent))


def _groups(sets: DataFrame, links: DataFrame) -> DataFrame:
    """(id, g) of every set, a set without links being its own group."""
    placed = sets.select("id").join(components(links), "id", "left")
    return materialize(placed.select("id", F.coalesce("component", "id").alias("g")))


def _matrix(placed: DataFrame) -> DataFrame:
    """(h, rate, lo, hi, b0, b1, ...): the token union of each group, as bits; and the sizes of the sets in it."""
    of_rate = placed.select(F.col("g").alias("h"), "n", "rate", "bits", F.explode(F.sequence(F.lit(0), F.lit(2))).alias("d")).select(
        "h", "n", (F.col("rate") + F.col("d") - 1).alias("rate"), F.slice("bits", F.col("d") * LONGS + 1, F.lit(LONGS)).alias("bits")
    )
    union = [F.bit_or(F.get("bits", F.lit(i))).alias(f"b{i}") for i in range(LONGS)]
    return of_rate.filter("rate >= 0").groupBy("h", "rate").agg(F.min("n").alias("lo"), F.max("n").alias("hi"), *union)


def _qualifying(asked: DataFrame, sets: DataFrame, groups: DataFrame, percent: int) -> DataFrame:
    """The (id, h) of ``asked`` whose set overlaps the token union of group ``h`` enough for a member to be similar."""
    matrix = _matrix(sets.join(groups, "id").join(asked.select(F.col("h").alias("g")).distinct(), "g", "left_semi"))
    own = sets.select("id", "n", "rate", F.slice("bits", LONGS + 1, LONGS).alias("own"))
    fits = asked.join(own, "id").join(matrix, ["h", "rate"])
    missed = sum((F.bit_count(F.get("own", F.lit(i)).bitwiseAND(F.bitwise_not(f"b{i}"))) for i in range(LONGS)), F.lit(0))
    # a similar member has lo shingles at least, and percent of this set's
    least = F.greatest(F.col("lo"), F.ceil(percent * F.col("n") / 100))
    sized = (100 * F.col("n") >= percent * F.col("lo")) & (100 * F.col("hi") >= percent * F.col("n"))
    return fits.filter(sized & ((100 + percent) * (F.col("n") - missed) >= percent * (F.col("n") + least))).select("id", "h")


def _first_asked(shared: DataFrame, sets: DataFrame, groups: DataFrame, percent: int) -> DataFrame:
    """Links of sets with the most central set of each of their parts, where the matrix lets them ask its group.

    A set is the more central, the more sets share its parts on average.
    """
    sizes = shared.groupBy("signature").agg(F.count(F.lit(1)).alias("m"))
    central = shared.join(sizes, "signature").groupBy("id").agg(F.avg("m").alias("centrality")).join(groups, "id")
    ranked = materialize(shared.join(central, "id"))
    best = F.max(F.struct("centrality", "id", "g")).alias("best")
    pivots = ranked.groupBy("signature").agg(best).select("signature", F.col("best.id").alias("member"), F.col("best.g").alias("h"))
    pairs = materialize(ranked.join(pivots, "signature").filter("g <> h").select("id", "h", "member").distinct())
    open_ = _qualifying(pairs.select("id", "h").distinct(), sets, groups, percent)
    return materialize(_verified(pairs.join(open_, ["id", "h"]).select(F.col("id").alias("src"), F.col("member").alias("dst")), sets, percent))


def _all_asked(shared: DataFrame, sets: DataFrame, groups: DataFrame, needs: DataFrame, percent: int) -> DataFrame:
    """All links between sets of different groups that share enough parts, through the matrix."""
    size = groups.groupBy("g").agg(F.count(F.lit(1)).alias("size"))
    placed = shared.join(groups.join(size, "g"), "id")
    ends = placed.groupBy("signature").agg(F.min("g").alias("a"), F.max("g").alias("b"))
    apart = materialize(placed.join(ends.filter("a < b").select("signature"), "signature"))
    others = apart.groupBy("signature", F.col("g").alias("h")).agg(F.first("size").alias("other_size"))
    # a link is found from one side: the smaller group's sets ask
    asks = (F.col("size") < F.col("other_size")) | ((F.col("size") == F.col("other_size")) & (F.col("g") < F.col("h")))
    level = F.col("signature").bitwiseAND(F.lit(255))
    counted = apart.join(others, "signature").filter(asks).join(needs, "id").groupBy("id", "h", "low", "high").agg(
        F.count_if(level == F.col("level") % 256).alias("at_low"), F.count_if(level == (F.col("level") + 1) % 256).alias("at_high")
    )
    reached = materialize(counted.filter("at_low >= low OR at_high >= high").select("id", "h"))
    open_ = materialize(_qualifying(reached, sets, groups, percent))
    members = apart.select(F.col("g").alias("h"), F.col("id").alias("dst")).distinct()
    pairs = open_.join(members, "h").select(F.col("id").alias("src"), "dst")
    return materialize(_verified(pairs, sets, percent))


def links(docs: DataFrame, classes: DataFrame, own: DataFrame, width: int, percent: int, found: dict | None = None) -> DataFrame:
    """Links (src, dst) of distinct sets whose components are those of all links; the table ``own`` is deleted once read."""
    spark = docs.sparkSession
    needs = classes.select("id", "level", "low", "high")
    shared = _shared(own, needs)
    # all signatures are given back before texts travel
    release(own)
    sweep_shuffles(spark)
    candidates = shared.select("id").distinct()
    sets = materialize(_tokens_of(docs, classes.select("id", "first", "digest").join(candidates, "id"), width))
    sweep_shuffles(spark)
    hopeful = _hopeful(sets, sets.select("id", F.col("id").alias("g")), percent)
    sets, shared = sets.join(hopeful, "id", "left_semi"), materialize(shared.join(hopeful, "id", "left_semi"))
    steps = {"partition": _partition(sets, percent)}
    groups = _groups(sets, steps["partition"])
    steps["first asked"] = _first_asked(shared, sets, groups, percent)
    sweep_shuffles(spark)
    groups = _groups(sets, steps["partition"].unionByName(steps["first asked"]))
    apart = _hopeful(sets, groups, percent)
    left, rest = sets.join(apart, "id", "left_semi"), materialize(shared.join(apart, "id", "left_semi"))
    steps["all asked"] = _all_asked(rest, left, groups.join(apart, "id", "left_semi"), needs, percent)
    sweep_shuffles(spark)
    if found is not None:
        found |= {name: step.count() for name, step in steps.items()}
    return steps["partition"].unionByName(steps["first asked"]).unionByName(steps["all asked"])


def join(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, found: dict | None = None) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row of ``docs``; ``percent`` is 50 or more."""
    if not 50 <= percent <= 100:
        raise ValueError("the matrix compares rates next to each other: percent must be between 50 and 100")
    spark = docs.sparkSession
    signed = materialize(token_sets(docs, width, percent))
    all_sets = materialize(signed.drop("signatures"))
    named = all_sets.filter("doc_id IS NOT NULL AND n > 0")
    same = [F.first(c).alias(c) for c in ("n", "level", "low", "high")]
    # a class is a node of its own: a doc_id with several texts is in several, and may be the smallest of each
    smallest = named.groupBy("digest").agg(F.min("doc_id").alias("first"), *same)
    classes = materialize(smallest.withColumn("id", F.monotonically_increasing_id()))
    firsts = signed.select(F.col("doc_id").alias("first"), "digest", "signatures").join(classes.select("digest", "first", "id"), ["digest", "first"])
    own = materialize(firsts.select("id", "signatures"))
    release(signed)
    sweep_shuffles(spark)
    similar = links(docs, classes, own, width, percent, found)
    # rows with one id and several texts are one node: their classes are linked
    rows = all_sets.filter("doc_id IS NOT NULL")
    again = rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("rows")).filter("rows > 1").select("doc_id")
    ties = materialize(named.join(again, "doc_id").select("doc_id", "digest").distinct().join(classes.select("digest", "id"), "digest").select("doc_id", "id"))
    tied = ties.join(ties.groupBy("doc_id").agg(F.min("id").alias("dst")), "doc_id").select(F.col("id").alias("src"), "dst").filter("src <> dst")
    nodes = materialize(components(similar.unionByName(tied)))
    least = nodes.join(classes.select("id", "first"), "id").groupBy("component").agg(F.min("first").alias("least"))
    least = nodes.join(least, "component").select("id", "least")
    placed = classes.select("digest", "id", "first").join(least, "id", "left").select("digest", "id", F.coalesce("least", "first").alias("c"))
    of_id = ties.join(placed.select("id", "c"), "id").groupBy("doc_id").agg(F.min("c").alias("c_id"))
    out = all_sets.select("doc_id", F.col("n").alias("n_shingles"), "digest").join(placed.select("digest", "c"), "digest", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("c", "c_id", "doc_id"))
    return out.join(of_id, "doc_id", "left").select("doc_id", "n_shingles", component.alias("component_id"))


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one document of each component: the one with the smallest id.

    Rows without words or without an id have no component and stay; of rows that repeat an id, one stays,
    the same in every run.
    """
    placed = materialize(join(docs, width, percent))
    stays = placed.filter("doc_id = component_id").select("doc_id").distinct()
    one = F.row_number().over(Window.partitionBy("doc_id").orderBy(F.xxhash64("text"), "text"))
    kept = docs.join(stays, "doc_id", "left_semi").withColumn("row of id", one).filter("`row of id` = 1").drop("row of id")
    return kept.unionByName(docs.filter("doc_id IS NULL"))


def op9_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of all ``documents`` under three-word shingle similarity of 0.9 or more."""
    return join(load(spark, sf_dir, "documents"))


ORACLE_SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w FROM documents
), s AS (
  SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) END) AS g FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 90 * (x.n + y.n - c)),
r AS (SELECT doc_id AS id, doc_id AS x FROM documents UNION SELECT r.id, l.b FROM r JOIN l ON l.a = r.x)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id FROM documents d
LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT id AS doc_id, min(x) AS component_id FROM r GROUP BY id) c USING (doc_id)
"""
