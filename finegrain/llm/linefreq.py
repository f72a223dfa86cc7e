"""Cross-document line frequency as a quality rule (operator 7), DataFrame functions only.

Normalised lines are hashed, the distinct documents of each (host, line) are counted, a
line above the host's limit is boilerplate and a document that loses nearly all its words
with such lines is rejected.  The limit is a share of the host's documents, therefore a
host has at most (mean distinct lines a document) / SHARE flagged lines, whatever its size.

Flagged lines meet the documents by a join on (host, line), of which only hits are kept.

Defined cases: null texts are empty (no words, base_failed); a null host is a host of its
own; a row without doc_id counts as one document by its text; repeated rows count once as
documents and get equal results; extra columns are dropped on entry, and pass through
``without_flagged`` untouched (``__lines_`` names are reserved).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.llm.common import SPACE_WORD, small_side, stash, table, words

#: A line is boilerplate in a host from this share of the host's documents on, and from MIN_DOCS documents on.
SHARE, MIN_DOCS = 0.02, 20
#: A document is depleted when less than this share of its words is left.
LEFT = 0.2
#: Flagged (host, line) pairs up to this number are broadcast.
MAX_LINES = 200_000


def line_key(line: Column) -> Column:
    """Hash of a line, case, spaces at its ends and runs of spaces set aside."""
    return F.xxhash64(F.lower(F.trim(F.regexp_replace(line, r"[\x20\x09-\x0D]+", " "))))


def real_lines(text: Column) -> Column:
    """The lines of a text that have a word."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: x.rlike(SPACE_WORD))


def occurrences(docs: DataFrame) -> DataFrame:
    """(doc_id, host, text_key, who, at, line, n): every line with a word, its hash and number of words."""
    who = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("#"), F.xxhash64("text").cast("string")))
    line = F.transform(real_lines(F.col("text")), lambda x: F.struct(line_key(x).alias("line"), F.regexp_count(x, F.lit(SPACE_WORD)).alias("n")))
    d = docs.select("doc_id", F.col("source").alias("host"), F.xxhash64("text").alias("text_key"), F.xxhash64(who).alias("who"), F.posexplode_outer(line).alias("at", "x"))
    return d.select("doc_id", "host", "text_key", "who", "at", "x.line", "x.n")


def flagged_lines(occ: DataFrame, share: float = SHARE, min_docs: int = MIN_DOCS) -> DataFrame:
    """(host, line): hashes of the lines above the limit in their host."""
    sizes = occ.groupBy("host", "who").agg(F.lit(1).alias("one")).groupBy("host").agg(F.count("*").alias("docs"))
    each = occ.where(F.col("line").isNotNull()).groupBy("host", "line", "who").agg(F.lit(1).alias("one"))
    counts = each.groupBy("host", "line").agg(F.count("*").alias("n")).where(F.col("n") >= min_docs)
    s = sizes.select(F.col("host").alias("h"), "docs")
    return counts.join(s, F.col("host").eqNullSafe(F.col("h"))).where(F.col("n") > share * F.col("docs")).select("host", "line")


def flagged_hits(docs: DataFrame, share: float = SHARE, min_docs: int = MIN_DOCS) -> DataFrame:
    """The occurrences of flagged lines, repeated rows once."""
    occ = stash(occurrences(docs), "linefreq-lines")
    bad = stash(flagged_lines(occ, share, min_docs), "linefreq-flagged")
    f = small_side(bad.select(F.col("host").alias("h"), F.col("line").alias("l")), bad.count(), MAX_LINES)
    hit = occ.join(f, (F.col("line") == F.col("l")) & F.col("host").eqNullSafe(F.col("h")))
    return hit.select("doc_id", "host", "text_key", "at", "line", "n").dropDuplicates(["doc_id", "host", "text_key", "at"])


def _same_row(left: DataFrame, right: DataFrame, text: Column, host: Column) -> Column:
    return left["doc_id"].eqNullSafe(right["__lines_id"]) & (text == right["__lines_text"]) & host.eqNullSafe(right["__lines_host"])


_KEYS = (("doc_id", "__lines_id"), ("text_key", "__lines_text"), ("host", "__lines_host"))


def without_flagged(docs: DataFrame, share: float = SHARE, min_docs: int = MIN_DOCS) -> DataFrame:
    """docs with ``text`` freed of the flagged lines, plus n_removed_lines; every row stays."""
    hit = flagged_hits(docs.select("doc_id", "text", "source"), share, min_docs)
    cut = hit.groupBy(*[F.col(a).alias(b) for a, b in _KEYS]).agg(F.collect_set("line").alias("__lines_gone"))
    d = docs.join(cut, _same_row(docs, cut, F.xxhash64(docs["text"]), docs["source"]), "left")
    lines, gone = F.split("text", "\n"), F.col("__lines_gone")
    stays = F.filter(lines, lambda x: ~(x.rlike(SPACE_WORD) & F.array_contains(gone, line_key(x))))
    d = d.withColumn("__lines_left", F.when(gone.isNull(), lines).otherwise(stays))
    d = d.withColumn("n_removed_lines", F.when(gone.isNull(), 0).otherwise(F.size(lines) - F.size("__lines_left")).cast("long"))
    d = d.withColumn("text", F.when(gone.isNull(), F.col("text")).otherwise(F.array_join("__lines_left", "\n")))
    return d.drop("__lines_gone", "__lines_left", *[b for _, b in _KEYS])


def line_rules(docs: DataFrame, share: float = SHARE, min_docs: int = MIN_DOCS, left: float = LEFT) -> DataFrame:
    """The base counts and the verdict, one row per document row."""
    hit = flagged_hits(docs.select("doc_id", "text", "source"), share, min_docs)
    lost = hit.groupBy(*[F.col(a).alias(b) for a, b in _KEYS]).agg(F.sum("n").alias("lost"))
    d = docs.select("doc_id", F.col("source").alias("host"), F.xxhash64("text").alias("text_key"), F.coalesce("text", F.lit("")).alias("text"))
    d = d.withColumns({"ws": words(F.col("text"), SPACE_WORD), "lines": real_lines(F.col("text"))})
    d = d.withColumn("hs", F.transform("ws", lambda x: F.xxhash64(x)))
    eight = F.transform(F.sequence(F.lit(0), F.size("hs") - 8), lambda i: F.xxhash64(*[F.get("hs", i + j) for j in range(8)]))
    d = d.withColumn("grams", F.when(F.size("hs") >= 8, eight).otherwise(F.expr("CAST(array() AS ARRAY<BIGINT>)")))
    d = d.select(
        "doc_id", "host", "text_key", F.size("ws").cast("long").alias("n_words"),
        (F.length("text") - F.regexp_count("text", F.lit(r"[\x20\x09-\x0D]"))).cast("long").alias("word_chars"),
        F.regexp_count("text", F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.when(F.size(F.array_distinct("grams")) < F.size("grams"), F.col("grams")).alias("grams"))
    # Repeated windows: hashes sorted with their places, neighbours compared, places sorted again, runs measured.
    d = d.withColumn("pairs", F.array_sort(F.transform("grams", lambda x, i: F.struct(x.alias("h"), i.alias("at")))))
    same = lambda i, j: F.coalesce(F.get("pairs", i)["h"] == F.get("pairs", j)["h"], F.lit(False))
    d = d.withColumn("spots", F.array_sort(F.transform(
        F.filter(F.sequence(F.lit(0), F.size("pairs") - 1), lambda i: same(i, i + 1) | F.when(i > 0, same(i, i - 1)).otherwise(F.lit(False))), lambda i: F.get("pairs", i)["at"])))
    step = F.aggregate("spots", F.struct(F.lit(-8).alias("last"), F.lit(0).alias("n")), lambda a, p: F.struct(p.alias("last"), (a["n"] + F.least(p - a["last"], F.lit(8))).alias("n")), lambda a: a["n"])
    d = d.withColumn("n_repeat_words", F.coalesce(step, F.lit(0)).cast("long"))
    d = d.drop("grams", "pairs", "spots")
    d = d.join(lost, _same_row(d, lost, d["text_key"], d["host"]), "left").withColumn("n_removed_words", F.coalesce("lost", F.lit(0)).cast("long"))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    depleted = (F.col("n_removed_words") > 0) & (F.col("n_words") - F.col("n_removed_words") < left * F.col("n_words"))
    return d.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & ~depleted).alias("kept"), "n_removed_words")


def op7_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_rules(table(spark, sf_dir, "documents", "doc_id", "text", "source"))


OP7_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rid, coalesce(CAST(doc_id AS VARCHAR), '#' || coalesce(text, chr(0))) AS who, doc_id, coalesce(source, chr(0)) AS host, coalesce(text, '') AS text,
    regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM documents
), ln AS (
  SELECT rid, who, host, lower(trim(regexp_replace(x, '[\x20\x09-\x0D]+', ' ', 'g'))) AS l, len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) AS n
  FROM (SELECT rid, who, host, unnest(lines) AS x FROM d)
), hs AS (SELECT host, count(DISTINCT who) AS docs FROM d GROUP BY host
), fl AS (
  SELECT host, l FROM (SELECT host, l, count(DISTINCT who) AS n FROM ln GROUP BY host, l) JOIN hs USING (host) WHERE n >= 20 AND n > 0.02 * docs
), rm AS (SELECT rid, sum(n) AS n FROM ln SEMI JOIN fl USING (host, l) GROUP BY rid
), g AS (
  SELECT rid, p, array_to_string(ws[p + 1 : p + 8], ' ') AS w FROM (SELECT rid, ws, unnest(range(0, len(ws) - 7)) AS p FROM d WHERE len(ws) >= 8)
), rp AS (
  SELECT rid, count(DISTINCT x) AS n FROM (SELECT rid, unnest(range(p, p + 8)) AS x FROM g SEMI JOIN (SELECT rid, w FROM g GROUP BY rid, w HAVING count(*) > 1) USING (rid, w)) GROUP BY rid
), m AS (
  SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words,
    CAST(length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars,
    CAST(length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
    CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, CAST(coalesce(rp.n, 0) AS BIGINT) AS n_repeat_words,
    CAST(coalesce(rm.n, 0) AS BIGINT) AS n_removed_words
  FROM d LEFT JOIN rp USING (rid) LEFT JOIN rm USING (rid)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND NOT (n_removed_words > 0 AND n_words - n_removed_words < 0.2 * n_words) AS kept,
  n_removed_words
FROM m
"""
