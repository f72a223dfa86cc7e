"""Cross-site boilerplate lines by distinct-site spread (operator 10).

Each line hash has a HyperLogLog sketch of the sites that it occurs on, kept as rows
(line, register) -> largest rank, so sketches merge by an ordinary max aggregation with
map-side combining and a line never holds more than REGISTERS rows.  Lines whose estimate
is far from the limit are settled by it; lines near the limit are counted exactly.  A line
over the limit stays in one document (the smallest doc_id that holds it) and goes from
all others.

Defined cases: null texts stay null and have no lines; a null site is a site of its own;
a null doc_id is larger than every other id, such rows are told apart by their text;
repeated rows get equal results; lines of fewer than ``least`` words are left alone (MIN_WORDS in
op10, whose SQL says so; 1, every line with a word, in the pipeline); extra columns pass through
``drop_boilerplate`` untouched (``__spread_`` names are reserved).
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.llm.common import SPACE_WORD, small_side, stash, table

#: A line on this many sites or more is boilerplate.
SITES = 8
MIN_WORDS = 5
REGISTERS = 256
#: Estimates within this factor of the limit are counted exactly (over 15 standard errors at this size).
NEAR = 2.0
#: Flagged lines up to this number are broadcast.
MAX_LINES = 200_000

_LAST = 9223372036854775807


def line_key(line: Column) -> Column:
    return F.xxhash64(F.lower(F.trim(F.regexp_replace(line, r"[\x20\x09-\x0D]+", " "))))


def _counts(line: Column, least: int) -> Column:
    return F.regexp_count(line, F.lit(SPACE_WORD)) >= least


def keys_of(text: Column, least: int = MIN_WORDS) -> Column:
    """Distinct hashes of the lines of a text that are long enough to count."""
    return F.array_distinct(F.transform(F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: _counts(x, least)), line_key))


def occurrences(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """(line, site, doc, doc_id, text_key): one row for each distinct line of a document."""
    doc = F.coalesce(F.col("doc_id").cast("long"), F.lit(_LAST))
    return docs.select(F.coalesce(F.col("source"), F.lit("\u0000")).alias("site"), doc.alias("doc"), "doc_id", F.xxhash64("text").alias("text_key"), F.explode(keys_of(F.col("text"), least)).alias("line"))


def sketches(occ: DataFrame) -> DataFrame:
    """(line, register) -> rank: the sparse HyperLogLog sketches of all lines, and the first document."""
    h = F.xxhash64(F.lit("site"), "site")
    bits = int(math.log2(REGISTERS))
    rest = F.shiftrightunsigned(h, bits)
    rank = F.lit(64 - bits + 1) - F.length(F.bin(rest)) + F.when(rest == 0, 1).otherwise(0)
    return occ.select("line", "doc", F.pmod(h, F.lit(REGISTERS)).cast("int").alias("register"), rank.cast("int").alias("rank")).groupBy("line", "register").agg(F.max("rank").alias("rank"), F.min("doc").alias("first"))


def estimates(sk: DataFrame) -> DataFrame:
    """(line, sites, first): HyperLogLog estimate, by linear counting while registers are empty."""
    m = REGISTERS
    alpha = 0.7213 / (1 + 1.079 / m)
    e = sk.groupBy("line").agg(F.count("*").alias("used"), F.sum(F.pow(F.lit(2.0), -F.col("rank"))).alias("s"), F.min("first").alias("first"))
    raw = alpha * m * m / (F.col("s") + (m - F.col("used")))
    linear = m * F.log(m / (m - F.col("used")))
    return e.select("line", F.when((F.col("used") < m) & (raw <= 2.5 * m), linear).otherwise(raw).alias("sites"), "first")


def boilerplate(occ: DataFrame, sites: int = SITES) -> DataFrame:
    """(line, first): lines on at least ``sites`` distinct sites."""
    est = stash(estimates(sketches(occ)).where(F.col("sites") >= sites / NEAR), "spread-estimates")
    near = est.where(F.col("sites") <= sites * NEAR).select("line", "first")
    pairs = occ.select("line", "site").join(small_side(near, near.count(), MAX_LINES), "line").groupBy("line", "site").agg(F.min("first").alias("first"))
    exact = pairs.groupBy("line").agg(F.count("*").alias("n"), F.min("first").alias("first")).where(F.col("n") >= sites).select("line", "first")
    return est.where(F.col("sites") > sites * NEAR).select("line", "first").unionByName(exact)


def removals(docs: DataFrame, sites: int = SITES, least: int = MIN_WORDS) -> DataFrame:
    """(__spread_id, __spread_text, __spread_gone): for each document that loses lines, their hashes."""
    occ = stash(occurrences(docs, least), "spread-occurrences")
    bad = stash(boilerplate(occ, sites), "spread-lines")
    hit = occ.join(small_side(bad, bad.count(), MAX_LINES), "line").where(F.col("doc") != F.col("first"))
    return hit.groupBy(F.col("doc_id").alias("__spread_id"), F.col("text_key").alias("__spread_text")).agg(F.collect_set("line").alias("__spread_gone"))


def drop_boilerplate(docs: DataFrame, sites: int = SITES, least: int = MIN_WORDS) -> DataFrame:
    """docs with ``text`` rewritten, plus n_lines and n_removed (which replace columns of those names); every row stays."""
    cut, gone = removals(docs.select("doc_id", "text", "source"), sites, least), F.col("__spread_gone")
    d = docs.join(cut, docs["doc_id"].eqNullSafe(cut["__spread_id"]) & (F.xxhash64(docs["text"]) == cut["__spread_text"]), "left")
    lines = F.split("text", "\n")
    stays = F.filter(lines, lambda x: ~(_counts(x, least) & F.array_contains(gone, line_key(x))))
    d = d.withColumn("__spread_kept", F.when(gone.isNull(), lines).otherwise(stays))
    n = F.when(F.col("text").isNull(), 0).otherwise(F.size(lines))
    left = F.when(F.col("text").isNull(), 0).otherwise(F.size("__spread_kept"))
    d = d.withColumns({"n_lines": n.cast("long"), "n_removed": (n - left).cast("long")})
    d = d.withColumn("text", F.when(gone.isNull(), F.col("text")).otherwise(F.array_join("__spread_kept", "\n")))
    return d.drop("__spread_id", "__spread_text", "__spread_gone", "__spread_kept")


def op10_line_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = drop_boilerplate(table(spark, sf_dir, "documents", "doc_id", "text", "source"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


OP10_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(source, chr(0)) AS site, string_split(text, chr(10)) AS lines FROM documents
), ln AS (
  SELECT rid, doc_id, site, i, lines[i] AS raw, lower(trim(regexp_replace(lines[i], '[\x20\x09-\x0D]+', ' ', 'g'))) AS l,
    len(regexp_extract_all(lines[i], '[^\x20\x09-\x0D]+')) >= 5 AS counts
  FROM (SELECT *, unnest(range(1, len(lines) + 1)) AS i FROM d)
), bad AS (
  SELECT l, min(doc_id) AS first FROM ln WHERE counts GROUP BY l HAVING count(DISTINCT site) >= 8
), k AS (
  SELECT rid, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_removed, string_agg(raw, chr(10) ORDER BY i) FILTER (WHERE NOT gone) AS kept
  FROM (SELECT ln.*, counts AND first IS NOT NULL AND doc_id <> first AS gone FROM ln LEFT JOIN bad USING (l)) GROUP BY rid
)
SELECT doc_id, CAST(coalesce(n_lines, 0) AS BIGINT) AS n_lines, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS text_sha256
FROM d LEFT JOIN k USING (rid)
"""
