"""DuckDB SQL that computes the core workloads independently: string k-mers, recursive walks."""

from __future__ import annotations

from kmergraph.sources import derived

G = ", 'g'"
SHRED = derived.shred()
FOLD = derived.fold_documents(G)


def kmers(reads: str, width: int, keep: str = "") -> str:
    """(kmer[, keep]) windows of a SELECT with seq."""
    return (
        f"SELECT substr(seq, CAST(i AS INT), {width}) AS kmer{keep} FROM (SELECT *, unnest(generate_series(1, length(seq) - {width - 1})) AS i "
        f"FROM ({reads}) rr WHERE length(seq) >= {width}) ww"
    )


def edges(reads: str, k: int, theta: int) -> str:
    return f"SELECT kmer, count(*) AS cov FROM ({kmers(reads, k + 1)}) kk GROUP BY kmer HAVING count(*) > {theta}"


def graph(reads: str, k: int, theta: int) -> str:
    """WITH parts: e (p, s, cov), deg (vertex, deg_in, deg_out, vtype), plain (vertex), link (p, s)."""
    return f"""
    e AS MATERIALIZED (SELECT substr(kmer, 1, {k}) AS p, substr(kmer, 2, {k}) AS s, cov, kmer FROM ({edges(reads, k, theta)}) ee),
    sides AS (SELECT p AS vertex, 0 AS i, 1 AS o FROM e UNION ALL SELECT s, 1, 0 FROM e),
    deg0 AS (SELECT vertex, CAST(sum(i) AS BIGINT) AS deg_in, CAST(sum(o) AS BIGINT) AS deg_out FROM sides GROUP BY vertex),
    deg AS MATERIALIZED (SELECT *, CASE WHEN deg_in + deg_out = 1 THEN '1' WHEN deg_in = 1 AND deg_out = 1 THEN '1-1' ELSE 'm-n' END AS vtype FROM deg0),
    plain AS (SELECT vertex FROM deg WHERE vtype <> 'm-n'),
    link AS (SELECT p, s, cov FROM e WHERE p IN (SELECT vertex FROM plain) AND s IN (SELECT vertex FROM plain))"""


def walks(reads: str, k: int, theta: int) -> str:
    """After :func:`graph`: walk (start, cur, pos), ends (start, fin, n)."""
    return f"""{graph(reads, k, theta)},
    walk AS (
      SELECT vertex AS start, vertex AS cur, CAST(0 AS BIGINT) AS pos FROM plain WHERE vertex NOT IN (SELECT s FROM link)
      UNION ALL SELECT w.start, l.s, w.pos + 1 FROM walk w JOIN link l ON l.p = w.cur),
    ends AS (SELECT start, arg_max(cur, pos) AS fin, max(pos) + 1 AS n FROM walk GROUP BY start)"""


def cycles(reads: str, k: int, theta: int) -> str:
    """After :func:`walks`: loops (origin, cur) on cycles."""
    return f"""{walks(reads, k, theta)},
    oncycle AS (SELECT vertex FROM plain WHERE vertex NOT IN (SELECT cur FROM walk)),
    loops AS (
      SELECT vertex AS origin, vertex AS cur FROM oncycle
      UNION SELECT x.origin, l.s FROM loops x JOIN link l ON l.p = x.cur)"""


def contigs(reads: str, k: int, theta: int) -> str:
    """After :func:`walks`: contig (seq, len, cov, nb_left, nb_right); paths only."""
    return f"""{walks(reads, k, theta)},
    body AS (
      SELECT w.start, string_agg(CASE WHEN pos = 0 THEN cur ELSE substr(cur, {k}) END, '' ORDER BY pos) AS seq FROM walk w GROUP BY w.start),
    touched AS (
      SELECT w.start, min(e.cov) AS cov FROM walk w JOIN e ON e.p = w.cur OR e.s = w.cur GROUP BY w.start),
    contig AS (
      SELECT b.seq, length(b.seq) AS len, t.cov, el.p AS nb_left, er.s AS nb_right
      FROM body b JOIN ends n USING (start) LEFT JOIN touched t USING (start)
      LEFT JOIN e el ON el.s = b.start LEFT JOIN e er ON er.p = n.fin)"""


def query(parts: str, body: str) -> str:
    return f"WITH RECURSIVE {parts} {body}"
