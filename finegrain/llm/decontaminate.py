"""Benchmark decontamination by winnowing (operator 2), DataFrame functions only.

A document's k-gram hashes are winnowed: of every ``w`` neighbouring hashes the least is
kept.  With k + w - 1 = WINDOW, any span of WINDOW words that both sides share leaves one
fingerprint on both.  Documents with a common fingerprint have the hit extended: the
windows around each hit position are compared word for word with the benchmark's windows,
so a hash collision never counts.  Items shorter than WINDOW are one window, found by
their own k = length, w = 1.

Defined cases: null or empty texts have no words and no hits; a null item_id marks words
but is not listed; repeated rows give equal rows; extra columns are dropped on entry; an
empty benchmark hits nothing.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.llm.common import LETTER_WORD, ascii_lower, small_side, stash, table, words

WINDOW = 10
K = 5
#: Benchmark fingerprints up to this number travel in the plan; beyond it both sides are joined by shuffle.
MAX_PRINTS = 50_000
#: Benchmark windows up to this number are broadcast.
MAX_WINDOWS = 500_000


def gram_hashes(hashes: Column, k: int) -> Column:
    """The hash of every k neighbouring words, by position."""
    n = F.size(hashes)
    spots = F.sequence(F.lit(0), n - k)
    return F.when(n >= k, F.transform(spots, lambda i: F.xxhash64(*[F.get(hashes, i + j) for j in range(k)]))).otherwise(F.expr("CAST(array() AS ARRAY<BIGINT>)"))


def least_of(grams: Column, i: Column, w: int) -> Column:
    """The winnowed hash of the w neighbours from i on."""
    return F.least(*[F.get(grams, i + j) for j in range(w)]) if w > 1 else F.get(grams, i)


def winnowed(grams: Column, w: int) -> Column:
    """All fingerprints: the least hash of each run of w neighbours."""
    n = F.size(grams)
    return F.when(n >= w, F.array_distinct(F.transform(F.sequence(F.lit(0), n - w), lambda i: least_of(grams, i, w)))).otherwise(F.expr("CAST(array() AS ARRAY<BIGINT>)"))


def item_windows(benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """(item_id, length, at, window_text): every window of each item, a shorter item as one."""
    w = benchmark.select("item_id", words(ascii_lower(F.col("text")), LETTER_WORD).alias("ws")).where(F.size("ws") > 0)
    w = w.withColumn("length", F.least(F.size("ws"), F.lit(window)))
    w = w.select("item_id", "ws", "length", F.explode(F.expr("sequence(0, size(ws) - length)")).alias("at"))
    return w.select("item_id", "length", F.expr("array_join(slice(ws, at + 1, length), ' ')").alias("window_text")).distinct()


def item_prints(windows: DataFrame, k: int = K) -> DataFrame:
    """(length, print): for full windows their winnowed k-gram hash, for short items their own hash."""
    h = windows.select("length", F.split("window_text", " ").alias("ws")).withColumn("hs", F.transform("ws", lambda x: F.xxhash64(x)))
    full = h.where(F.col("length") == WINDOW).withColumn("grams", gram_hashes(F.col("hs"), k))
    prints = full.select("length", F.explode(winnowed(F.col("grams"), WINDOW - k + 1)).alias("print"))
    for n in range(1, WINDOW):
        short = h.where(F.col("length") == n)
        prints = prints.unionByName(short.select("length", F.get(gram_hashes(F.col("hs"), n), F.lit(0)).alias("print")))
    return prints.distinct()


def _starts(grams: Column, n: int, k: int, known: list[int]) -> Column:
    """Places of n-word windows around each benchmark hash, for texts whose winnowed hashes hold one."""
    w = n - k + 1
    hit = F.exists(F.sequence(F.lit(0), F.size(grams) - w), lambda i: least_of(grams, i, w).isin(known))
    spots = F.filter(F.sequence(F.lit(0), F.size(grams) - 1), lambda i: F.get(grams, i).isin(known))
    around = F.transform(spots, lambda p: F.sequence(F.greatest(p - (n - k), F.lit(0)), F.least(p, F.size("ws") - n)))
    return F.when((F.size(grams) >= w) & hit, F.array_distinct(F.flatten(around))).otherwise(F.expr("CAST(array() AS ARRAY<INT>)"))


def _cut(n: int) -> Column:
    """The windows at those places with their words."""
    text = lambda s: F.array_join(F.slice(F.col("ws"), s + 1, F.lit(n)), " ")
    return F.transform(F.col(f"s{n}"), lambda s: F.struct(s.alias("at"), F.lit(n).alias("length"), text(s).alias("window_text")))


def _marked(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The columns of ``contamination`` and text_key, a hash of the text to find the row again."""
    spark = docs.sparkSession
    windows = stash(item_windows(benchmark.select("item_id", "text")), "winnow-windows")
    prints = item_prints(windows)
    n_windows = windows.count()
    fits = prints.count() <= MAX_PRINTS
    lengths = sorted(r[0] for r in windows.select("length").distinct().collect())  # at most WINDOW values

    d = docs.select("doc_id", F.xxhash64("text").alias("text_key"), words(ascii_lower(F.col("text")), LETTER_WORD).alias("ws"))
    d = d.withColumn("hs", F.transform("ws", lambda x: F.xxhash64(x)))
    found = []
    for n in lengths:
        k = K if n == WINDOW else n
        w, name = n - k + 1, f"g{n}"
        d = d.withColumn(name, gram_hashes(F.col("hs"), k))
        g = F.col(name)
        if fits:
            known = [r[0] for r in prints.where(F.col("length") == n).select("print").collect()]  # at most MAX_PRINTS
            found.append(_starts(g, n, k, known))
        else:
            found.append(F.when(F.size(g) >= w, F.sequence(F.lit(0), F.size("ws") - n)).otherwise(F.expr("CAST(array() AS ARRAY<INT>)")))
    if not fits:
        d = _sharing(d, lengths, prints)
    d = d.withColumns({f"s{n}": s for n, s in zip(lengths, found, strict=True)})
    spans = F.concat(*[_cut(n) for n in lengths]) if lengths else F.expr("CAST(array() AS ARRAY<STRUCT<at: INT, length: INT, window_text: STRING>>)")
    if not fits:
        spans = F.when(F.col("sharing"), spans)
    kept = stash(d.select("doc_id", "text_key", F.size("ws").cast("long").alias("n_words"), spans.alias("spans")), "winnow-spans")

    near = kept.where(F.size("spans") > 0).select("doc_id", "text_key", F.explode("spans").alias("x")).select("doc_id", "text_key", "x.*")
    distinct = windows.select("length", "window_text").distinct()
    hits = near.join(small_side(distinct, n_windows, MAX_WINDOWS), ["length", "window_text"]).dropDuplicates(["doc_id", "text_key", "at", "length"])
    covered = F.size(F.array_distinct(F.flatten(F.transform(F.collect_list(F.struct("at", "length")), lambda x: F.sequence(x["at"], x["at"] + x["length"] - 1)))))
    marks = hits.groupBy("doc_id", "text_key").agg(covered.cast("long").alias("n_hit"))
    ids = hits.select("doc_id", "text_key", "length", "window_text").distinct().join(small_side(windows.where(F.col("item_id").isNotNull()), n_windows, MAX_WINDOWS), ["length", "window_text"])
    ids = ids.groupBy("doc_id", "text_key").agg(F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias("items"))
    per_doc = marks.alias("m").join(ids.alias("i"), F.col("m.doc_id").eqNullSafe(F.col("i.doc_id")) & (F.col("m.text_key") == F.col("i.text_key")), "left")
    per_doc = per_doc.select(F.col("m.doc_id").alias("k_id"), F.col("m.text_key").alias("k_text"), "n_hit", "items")
    out = kept.select("doc_id", "text_key", "n_words").join(per_doc, F.col("doc_id").eqNullSafe(F.col("k_id")) & (F.col("text_key") == F.col("k_text")), "left")
    items = F.coalesce(F.col("items"), F.expr("CAST(array() AS ARRAY<STRING>)"))
    n_hit = F.coalesce(F.col("n_hit"), F.lit(0)).cast("long")
    return out.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size(items).cast("long").alias("n_items"),
        F.sha2(F.array_join(items, ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"), "text_key")


def contamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated: one row per document row."""
    return _marked(docs, benchmark).drop("text_key")


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs without contaminated rows, found by id and text: a clean row that shares its id with one stays."""
    bad = _marked(docs, benchmark).where("contaminated").select(F.col("doc_id").alias("__bad_id"), F.col("text_key").alias("__bad_text")).distinct()
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["__bad_id"]) & (F.xxhash64(docs["text"]) == bad["__bad_text"]), "left_anti")


def _sharing(d: DataFrame, lengths: list[int], prints: DataFrame) -> DataFrame:
    """Mark documents with a common fingerprint by a join, for benchmarks too large for the plan."""
    each = [
        d.select("doc_id", "text_key", F.lit(n).alias("length"), F.explode(winnowed(F.col(f"g{n}"), (WINDOW - K + 1) if n == WINDOW else 1)).alias("print"))
        for n in lengths
    ]
    keys = reduce(DataFrame.unionByName, each).join(prints, ["length", "print"], "left_semi").select(F.col("doc_id").alias("k_id"), F.col("text_key").alias("k_text"), F.lit(True).alias("sharing")).distinct()
    out = d.join(keys, F.col("doc_id").eqNullSafe(F.col("k_id")) & (F.col("text_key") == F.col("k_text")), "left")
    return out.withColumn("sharing", F.coalesce("sharing", F.lit(False))).drop("k_id", "k_text")


def op2_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))


OP2_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws
  FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws
  FROM benchmark
), bw AS (
  SELECT DISTINCT item_id, least(len(ws), 10) AS l, array_to_string(ws[p + 1 : p + least(len(ws), 10)], ' ') AS w
  FROM (SELECT item_id, ws, unnest(range(0, len(ws) - least(len(ws), 10) + 1)) AS p FROM b WHERE len(ws) > 0)
), ls AS (SELECT DISTINCT l FROM bw
), dw AS (
  SELECT rid, p, l, array_to_string(ws[p + 1 : p + l], ' ') AS w
  FROM (SELECT rid, ws, l, unnest(range(0, len(ws) - l + 1)) AS p FROM d, ls WHERE len(ws) >= l)
), hit AS (SELECT DISTINCT rid, p, l, w FROM dw SEMI JOIN (SELECT DISTINCT l, w FROM bw) USING (l, w)
), nh AS (SELECT rid, count(DISTINCT x) AS n FROM (SELECT rid, unnest(range(p, p + l)) AS x FROM hit) GROUP BY rid
), it AS (
  SELECT rid, list_sort(list(DISTINCT CAST(item_id AS VARCHAR))) AS items FROM hit JOIN bw USING (l, w) WHERE item_id IS NOT NULL GROUP BY rid
)
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(nh.n, 0) AS BIGINT) AS n_hit,
  CAST(coalesce(len(items), 0) AS BIGINT) AS n_items, sha256(coalesce(array_to_string(items, ','), '')) AS items_sha256,
  coalesce(nh.n, 0) > 0 AS contaminated
FROM d LEFT JOIN nh USING (rid) LEFT JOIN it USING (rid)
"""
