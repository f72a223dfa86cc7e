"""Merkle fixity audit of archived records (operator 1).

Records lie in archive files at ordered offsets.  Every replica is a record table of its own
and gets a hash tree: leaves are record digests with their offset range, an inner node
digests up to ``FANOUT`` children in order, file roots meet in blocks of files and those in
one replica root.  The audit compares the two replica roots first and ends there if they
are equal; else it goes down, level by level, only below nodes that differ, and the records
below differing leaves are paired by id and told apart as corrupt, lost, added or moved (the
same bytes at another place).

No file is one task's work: equal records are counted before they are ordered, and the
offsets in a file are prefix sums in two steps, over (id, digest prefix) and inside it.

Defined cases: a null payload is an empty record; a null id falls to files chosen by
digest, so that no file takes all of them (such a record, once damaged, is one lost and one
added); repeated rows are separate records in one file, next to each other by digest, and
those of one id are paired in that order; an empty table has no nodes and an empty report.
Columns other than the named ones are dropped on entry, so clashing names do not matter.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from finegrain.llm.common import stash, table

FANOUT = 16
IDS_PER_FILE = 256
#: Files for records without an id.
LOOSE_FILES = 4096
#: Hex digits of the digest that cut the records of one id in a file; equal records that one row makes at a time; files of a block.
PREFIX, COPIES, BLOCK = 3, 65_536, 256


def _header(record_id: Column, url: Column, length: Column) -> Column:
    """The WARC header block of a response record; its length shifts the offsets."""
    return F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: response\r\nWARC-Target-URI: "), F.coalesce(url, F.lit("")),
        F.lit("\r\nWARC-Record-ID: "), F.coalesce(record_id.cast("string"), F.lit("")),
        F.lit("\r\nContent-Length: "), length.cast("string"), F.lit("\r\n\r\n"),
    )


def records(df: DataFrame, id_col: str, url_col: str, payload_col: str, replica: str = "") -> DataFrame:
    """(file_id, ordinal, record_id, copy, start, stop, digest): one row per record, ordered in its file by id, then digest.

    ``copy`` counts the records of one id in the file.  Only digests and lengths are shuffled, never payloads.  ``replica`` names a second
    payload column whose digest is kept as ``digest_b`` with its own length.
    """
    body = lambda c: F.coalesce(F.col(c), F.lit(""))
    size = lambda c: F.octet_length(body(c)).cast("long")
    cols = {
        "record_id": F.col(id_col).cast("long"),
        "digest": F.sha2(F.concat(_header(F.col(id_col), F.col(url_col), size(payload_col)), body(payload_col)), 256),
        "length": F.octet_length(_header(F.col(id_col), F.col(url_col), size(payload_col))).cast("long") + size(payload_col) + 4,
    }
    if replica:
        cols["digest_b"] = F.sha2(F.concat(_header(F.col(id_col), F.col(url_col), size(replica)), body(replica)), 256)
    flat = df.select(*[c.alias(k) for k, c in cols.items()])
    loose = -1 - F.pmod(F.conv(F.substring("digest", 1, 8), 16, 10).cast("long"), F.lit(LOOSE_FILES))
    flat = flat.withColumn("file_id", F.coalesce(F.floor(F.col("record_id") / IDS_PER_FILE).cast("long"), loose))
    flat = flat.groupBy("file_id", *cols).agg(F.count("*").alias("m")).withColumn("prefix", F.substring("digest", 1, PREFIX))
    key = F.coalesce(F.col("record_id").cast("string"), F.lit(""))
    flat = flat.withColumn("key", key)
    some = flat.groupBy("file_id", "record_id", "key", "prefix").agg(F.sum("m").alias("sm"), F.sum(F.col("m") * F.col("length")).alias("sl"))
    before = Window.partitionBy("file_id").orderBy(F.col("record_id").asc_nulls_last(), "prefix").rowsBetween(Window.unboundedPreceding, -1)
    some = some.withColumns({"at": F.coalesce(F.sum("sm").over(before), F.lit(0)), "from": F.coalesce(F.sum("sl").over(before), F.lit(0))})
    some = some.withColumn("base", F.min("at").over(Window.partitionBy("file_id", "key"))).drop("record_id", "sm", "sl")
    inside = Window.partitionBy("file_id", "key", "prefix").orderBy(*[c for c in ("digest", "digest_b", "length") if c in flat.columns]).rowsBetween(Window.unboundedPreceding, -1)
    flat = flat.join(some, ["file_id", "key", "prefix"]).withColumns({
        "at": F.col("at") + F.coalesce(F.sum("m").over(inside), F.lit(0)), "from": F.col("from") + F.coalesce(F.sum(F.col("m") * F.col("length")).over(inside), F.lit(0))})
    flat = flat.withColumn("run", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("m") - 1) / COPIES))))
    flat = flat.withColumn("j", F.explode(F.sequence(F.col("run") * COPIES, F.least(F.col("m") - 1, F.col("run") * COPIES + COPIES - 1))))
    ordinal, start = F.col("at") + F.col("j"), F.col("from") + F.col("j") * F.col("length")
    return flat.select(
        "file_id", ordinal.alias("ordinal"), "record_id", (ordinal - F.col("base")).alias("copy"), start.alias("start"), (start + F.col("length")).alias("stop"),
        *[c for c in ("digest", "digest_b") if c in flat.columns])


def leaf_level(recs: DataFrame, digest: str = "digest") -> DataFrame:
    """Level 0 of the trees: a leaf binds the record's digest to its offset range."""
    bound = F.sha2(F.concat_ws(":", F.col(digest), F.col("start").cast("string"), F.col("stop").cast("string")), 256)
    return recs.select("file_id", F.lit(0).alias("level"), F.col("ordinal").alias("node"), bound.alias("hash"), "start", "stop")


def parents(level: DataFrame, number: int) -> DataFrame:
    """The next level: up to FANOUT children in order, with the offset range that they span."""
    child = F.struct("node", "hash")
    joined = F.concat_ws(",", F.transform(F.array_sort(F.collect_list(child)), lambda c: c["hash"]))
    return level.groupBy("file_id", F.floor(F.col("node") / FANOUT).cast("long").alias("node")).agg(
        F.sha2(joined, 256).alias("hash"), F.min("start").alias("start"), F.max("stop").alias("stop")
    ).select("file_id", F.lit(number).alias("level"), "node", "hash", "start", "stop")


def depth(records_in_file: int) -> int:
    """Levels above the leaves until one node is left."""
    n, d = max(records_in_file, 1), 0
    while n > 1:
        n, d = -(-n // FANOUT), d + 1
    return d


def build_tree(leaves: DataFrame, levels: int) -> list[DataFrame]:
    """Levels 0 to ``levels``; the last holds one node a file."""
    tree = [leaves]
    for k in range(1, levels + 1):
        tree.append(parents(tree[-1], k))
    return tree


def _in_order(key: str) -> Column:
    return F.concat_ws(",", F.transform(F.array_sort(F.collect_list(F.struct(key, "hash"))), lambda c: c["hash"]))


def file_blocks(top: DataFrame) -> DataFrame:
    """(block, hash): the file roots of BLOCK neighbouring files in one digest."""
    return top.groupBy(F.floor(F.col("file_id") / BLOCK).alias("block")).agg(F.sha2(_in_order("file_id"), 256).alias("hash"))


def replica_root(top: DataFrame) -> DataFrame:
    """One digest of all file roots: hashed per block of files first, so no task gets all of them."""
    return _root_of(file_blocks(top))


def _root_of(blocks: DataFrame) -> DataFrame:
    return blocks.agg(F.sha2(_in_order("block"), 256).alias("root"))


def _differ(x: DataFrame, y: DataFrame, keys: list[str]) -> DataFrame:
    """Keys whose hashes differ or that one side alone has."""
    other = y.select(*keys, F.col("hash").alias("other"))
    return x.select(*keys, "hash").join(other, keys, "full").where(~F.col("hash").eqNullSafe(F.col("other"))).select(*keys)


def descend(a: list[DataFrame], b: list[DataFrame], files: DataFrame | None = None) -> DataFrame:
    """Leaves (file_id, node) that differ or exist on one side only, found from the file roots down; ``files`` (file_id) are the files to look at."""
    bad = None
    for k in range(len(a) - 1, -1, -1):
        x, y = a[k], b[k]
        if bad is not None:
            up = bad.select("file_id", F.col("node").alias("up"))
            below = lambda t, up=up: t.join(up, (t["file_id"] == up["file_id"]) & (F.floor(t["node"] / FANOUT) == up["up"]), "left_semi")
            x, y = below(x), below(y)
        elif files is not None:
            x, y = x.join(files, "file_id", "left_semi"), y.join(files, "file_id", "left_semi")
        bad = stash(_differ(x, y, ["file_id", "node"]), f"fixity-bad-{k}")
    return bad


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two replicas' record tables: one row per record of either, with both places and digests and its status.

    status: same, moved (equal bytes at another place), corrupt, lost (only in a) or added (only in b).
    """
    a, b = stash(a, "fixity-a"), stash(b, "fixity-b")
    most = [r.agg(F.max("ordinal")).first()[0] for r in (a, b)]
    levels = depth(max((m for m in most if m is not None), default=0) + 1)
    trees = []
    for r, name in ((a, "a"), (b, "b")):
        tree = [leaf_level(r)]
        for k in range(1, levels + 1):
            tree.append(stash(parents(tree[-1], k), f"fixity-{name}{k}"))
        trees.append(tree)
    blocks = [stash(file_blocks(t[-1]), "fixity-blocks") for t in trees]
    roots = [_root_of(x).first()[0] for x in blocks]
    copy = {c: F.col(c).alias(f"{c}_b") for c in ("ordinal", "start", "stop", "digest")}
    if roots[0] == roots[1]:
        return a.select("file_id", "record_id", "ordinal", "start", "stop", "digest", *copy.values(), F.lit("same").alias("status"))
    block = _differ(blocks[0], blocks[1], ["block"])
    files = [t[-1].select("file_id") for t in trees]
    files = files[0].unionByName(files[1]).distinct().join(block, F.floor(F.col("file_id") / BLOCK) == block["block"], "left_semi")
    bad = descend(*trees, files).select("file_id", F.col("node").alias("ordinal"))
    key = F.coalesce(F.col("record_id").cast("string"), F.lit("")).alias("key")
    there = lambda r: r.join(bad, ["file_id", "ordinal"], "left_semi")
    x = there(a).select("file_id", key, "copy", "record_id", "ordinal", "start", "stop", "digest")
    y = there(b).select("file_id", key, "copy", F.col("record_id").alias("record_b"), *copy.values())
    status = F.when(F.col("digest_b").isNull(), "lost").when(F.col("digest").isNull(), "added").when(F.col("digest") != F.col("digest_b"), "corrupt").otherwise("moved")
    pairs = x.join(y, ["file_id", "key", "copy"], "full").withColumn("record_id", F.coalesce("record_id", "record_b"))
    names = ["file_id", "record_id", "ordinal", "start", "stop", "digest", *[f"{c}_b" for c in copy]]
    same = a.join(bad, ["file_id", "ordinal"], "left_anti").select(*names[:6], *copy.values(), F.lit("same").alias("status"))
    return same.unionByName(pairs.select(*names, status.alias("status")))


def audit(recs: DataFrame) -> DataFrame:
    """Replicas that share records and places (digest and digest_b of one table): one row per record with the verdict of the descent."""
    found = compare(recs.drop("digest_b"), recs.select("file_id", "ordinal", "record_id", "copy", "start", "stop", F.col("digest_b").alias("digest")))
    return _report(found)


def _report(found: DataFrame) -> DataFrame:
    return found.select("file_id", "ordinal", "record_id", "start", "stop", "digest", "digest_b", (F.col("status") == "corrupt").alias("corrupt"))


def damaged(payload: Column, record_id: Column) -> Column:
    """A simulated bad copy: the first character of about one record in 97 is replaced.

    The given tables hold one copy of each page, so the second replica is simulated.
    """
    hit = F.conv(F.substring(F.md5(F.coalesce(record_id.cast("string"), F.lit(""))), 1, 8), 16, 10).cast("long") % 97 == 5
    return F.when(hit, F.concat(F.lit("\u0001"), F.substring(payload, 2, 2147483647))).otherwise(payload)


def op1_merkle_fixity(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages", "page_id", "url", "html")
    second = pages.withColumn("html", damaged(F.col("html"), F.col("page_id")))
    return _report(compare(records(pages, "page_id", "url", "html"), records(second, "page_id", "url", "html")))


OP1_SQL = r"""
WITH p AS (
  SELECT page_id, coalesce(url, '') AS url, coalesce(html, '') AS a,
    coalesce(CASE WHEN CAST(concat('0x', substr(md5(coalesce(CAST(page_id AS VARCHAR), '')), 1, 8)) AS BIGINT) % 97 = 5 THEN chr(1) || substr(html, 2) ELSE html END, '') AS b
  FROM pages
), h AS (
  SELECT *, concat('WARC/1.1', chr(13), chr(10), 'WARC-Type: response', chr(13), chr(10), 'WARC-Target-URI: ', url, chr(13), chr(10), 'WARC-Record-ID: ', coalesce(CAST(page_id AS VARCHAR), ''), chr(13), chr(10), 'Content-Length: ') AS head FROM p
), f AS (
  SELECT page_id, concat(head, strlen(a), chr(13), chr(10), chr(13), chr(10), a) AS ra, concat(head, strlen(b), chr(13), chr(10), chr(13), chr(10), b) AS rb FROM h
), g AS (SELECT page_id AS record_id, sha256(ra) AS digest, sha256(rb) AS digest_b, strlen(ra) + 4 AS size FROM f
), o AS (
  SELECT *, coalesce(CAST(floor(record_id / 256) AS BIGINT), -1 - CAST(concat('0x', substr(digest, 1, 8)) AS BIGINT) % 4096) AS file_id FROM g
)
SELECT file_id, row_number() OVER w - 1 AS ordinal, record_id, CAST(sum(size) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) - size AS start,
  CAST(sum(size) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS stop, digest, digest_b, digest <> digest_b AS corrupt
FROM o WINDOW w AS (PARTITION BY file_id ORDER BY record_id NULLS LAST, digest)
"""
