"""SimHash near-duplicates through a Gray-order hierarchical index (operator 9).

Distinct fingerprints are cut into m > DISTANCE bit blocks; two fingerprints within
DISTANCE agree on m - DISTANCE whole blocks, so all fingerprints with one value of such
blocks form a bucket that can be searched alone; m grows with the number of fingerprints.  In a bucket the fingerprints are sorted by Gray rank
(neighbours in that order differ in few bits) and a hierarchy of groups is built over the
order: each node holds the mask of the bits on which its whole group agrees that no node
above it has fixed, and their pattern.  A query carries the differences that it has
accumulated on the way down and leaves a group as soon as they pass DISTANCE.  Large
buckets are cut into chunks, so no bucket is one task.  Each chunk is first searched by itself
and against one of them, which joins most of a large group of copies at linear cost; then
chunks meet only where their members do not hang together yet.

A bucket returns a spanning forest of its links (never all pairs); the forests of all
buckets are joined to components by distributed hooking to smaller neighbours with pointer jumping.

Defined cases: null and empty texts have fingerprint zero and are linked like any other;
texts of fewer than four words are one shingle; repeated rows share a fingerprint and a
component; a null doc_id takes its component's smallest id (null only if all are null);
an empty table gives an empty result; extra columns are dropped on entry.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from finegrain.llm.common import LOWER_BYTES, small_side, stash, table

SHINGLE, DISTANCE, SEED, BITS = 4, 4, 42, 64
#: Fingerprints of a bucket that one task searches at once; larger buckets go chunk against chunk.
CHUNK = 1000
#: Codes that a bucket should hold on average, so that small inputs do not make thousands of tiny groups.
BUCKET = 250
#: What a key costs beside its bucket's search (a shuffled row, a share of a group), in code comparisons.
KEY_COST = 1000
#: Roots that move in one pass, up to this number, are looked up by a broadcast.
MAX_HANGING = 200_000
#: Children of an index node, and fingerprints in a leaf group.
FAN, LEAF = 8, 8


def fingerprint(text: str | None) -> int:
    """The SimHash of one text."""
    return simhash(shingle_hashes(text))


def simhash(h: np.ndarray) -> int:
    """Each bit is the majority of the hashes' bits."""
    if not len(h):
        return 0
    ones = np.unpackbits(h.byteswap().view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(h)).tobytes(), "big")


def shingle_hashes(text: str | None, width: int = SHINGLE) -> np.ndarray:
    """XXH64 of every word shingle, repeats included."""
    ws = (text or "").encode("utf-8", "surrogatepass").translate(LOWER_BYTES).split()
    if not ws:
        return np.empty(0, dtype=np.uint64)
    joined, digest = b" ".join(ws), xxhash.xxh64_intdigest
    if len(ws) <= width:
        return np.array([digest(joined, SEED)], dtype=np.uint64)
    size = np.fromiter(map(len, ws), dtype=np.int64, count=len(ws))
    stop = np.cumsum(size + 1) - 1
    start = (stop - size)[: 1 - width].tolist()
    return np.array([digest(joined[a:b], SEED) for a, b in zip(start, stop[width - 1 :].tolist(), strict=True)], dtype=np.uint64)


def _batch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        yield pa.RecordBatch.from_arrays(
            [b.column("doc_id"), b.column("text_key"), pa.array([fingerprint(t.as_py()) for t in b.column("text")], type=pa.uint64()).view(pa.int64())], names=["doc_id", "text_key", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, text_key, fp): the 64 bits as a signed long, and a hash of the text to find the row again."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_key"), "text").mapInArrow(_batch, "doc_id long, text_key long, fp long")


def gray_rank(v: np.ndarray) -> np.ndarray:
    """Position of each code in the reflected Gray order (prefix exclusive-or of the bits)."""
    r = v.copy()
    for s in (1, 2, 4, 8, 16, 32):
        r ^= r >> np.uint64(s)
    return r


class GrayIndex:
    """Hierarchy over Gray-sorted codes.  ``levels[0]`` are leaf groups, the last is the top."""

    def __init__(self, codes: np.ndarray):
        self.order = np.argsort(gray_rank(codes), kind="stable")
        self.codes = codes[self.order]
        low = np.arange(0, len(codes), LEAF)
        ands, ors = np.bitwise_and.reduceat(self.codes, low), np.bitwise_or.reduceat(self.codes, low)
        self.spans, shared = [low], []
        shared.append((~(ands ^ ors), ands))
        while len(self.spans[-1]) > FAN:
            at = np.arange(0, len(self.spans[-1]), FAN)
            ands, ors = np.bitwise_and.reduceat(ands, at), np.bitwise_or.reduceat(ors, at)
            self.spans.append(at)
            shared.append((~(ands ^ ors), ands))
        #: Masks hold only what the parent has not fixed yet: the shared pattern moves up.
        self.nodes = []
        for k, (mask, pattern) in enumerate(shared):
            if k + 1 < len(shared):
                parent = np.arange(len(mask)) // FAN
                mask = mask & ~shared[k + 1][0][parent]
            self.nodes.append((mask, pattern))

    def pairs(self, queries: np.ndarray, distance: int = DISTANCE) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Blocks of (query position, position in the original codes) within the distance."""
        step = max(1, 2_000_000 // max(len(self.codes), 1) + 64)
        for lo in range(0, len(queries), step):
            q = np.arange(lo, min(lo + step, len(queries)))
            top = len(self.nodes) - 1
            n = len(self.nodes[top][0])
            who, node, spent = np.repeat(q, n), np.tile(np.arange(n), len(q)), np.zeros(len(q) * n, dtype=np.int64)
            for k in range(top, -1, -1):
                mask, pattern = self.nodes[k]
                spent = spent + np.bitwise_count((queries[who] ^ pattern[node]) & mask[node])
                go = spent <= distance
                who, node, spent = who[go], node[go], spent[go]
                width, count = (FAN, len(self.nodes[k - 1][0])) if k else (LEAF, len(self.codes))
                who, spent = np.repeat(who, width), np.repeat(spent, width)
                node = (node[:, None] * width + np.arange(width)).ravel()
                inside = node < count
                who, node, spent = who[inside], node[inside], spent[inside]
            near = np.bitwise_count(queries[who] ^ self.codes[node]) <= distance
            yield who[near], self.order[node[near]]


def forest(codes: np.ndarray, queries: np.ndarray | None = None, distance: int = DISTANCE, near: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None) -> list[tuple[int, int]]:
    """(position, root) of each code that has a link; positions run over codes, then queries.  ``near`` tells which pairs of positions are links, all if not given."""
    both = codes if queries is None else np.concatenate([codes, queries])
    up = np.arange(len(both))

    def root(i: int) -> int:
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    shift = 0 if queries is None else len(codes)
    for a, b in GrayIndex(codes).pairs(both[shift:] if queries is not None else codes, distance):
        a = a + shift
        if near is not None:
            real = near(a, b)
            a, b = a[real], b[real]
        # Most links join codes that already hang together: the vector test drops them first.
        for _ in range(3):
            ra, rb = up[a], up[b]
            lo, hi = np.minimum(ra, rb), np.maximum(ra, rb)
            new = (lo != hi) & (up[hi] == hi)
            if not new.any():
                break
            np.minimum.at(up, hi[new], lo[new])
            while not np.array_equal(up[up], up):
                up = up[up]
        open_ = up[a] != up[b]
        for x, y in zip(a[open_].tolist(), b[open_].tolist(), strict=True):
            rx, ry = root(x), root(y)
            if rx != ry:
                up[max(rx, ry)] = min(rx, ry)
        while not np.array_equal(up[up], up):
            up = up[up]
    return [(i, int(r)) for i, r in enumerate(up.tolist()) if i != r]


def blocks_for(codes: int, distance: int = DISTANCE) -> int:
    """Blocks to cut the bits into: the number for which a code meets the least work over all keys.

    With m blocks two near codes agree on m - distance of them, whichever those are: more
    blocks make more keys, and longer ones.  Few codes take distance + 1 blocks; each step
    up keeps buckets near BUCKET codes for about a hundred times as many.
    """
    def work(m: int) -> float:
        width = min(sum(w for _, w in part) for part in _parts(m, distance))
        return len(_parts(m, distance)) * (KEY_COST + max(BUCKET, codes / 2.0**width))

    return min(range(distance + 1, distance + 5), key=work)


def _parts(m: int, distance: int = DISTANCE) -> list[list[tuple[int, int]]]:
    """For each choice of m - distance of m blocks: their (lowest bit, width)."""
    cuts = [BITS * i // m for i in range(m + 1)]
    return [[(cuts[i], cuts[i + 1] - cuts[i]) for i in some] for some in combinations(range(m), m - distance)]


def _key(fp: Column, part: list[tuple[int, int]], codes: int) -> Column:
    """Value of the chosen blocks, less low bits while buckets would hold under BUCKET codes on average.

    A shorter key only joins buckets: codes that agree on the blocks still meet.
    """
    width = sum(w for _, w in part)
    drop = width - min(width, max(0, (max(codes, 1) // BUCKET).bit_length()))
    value = F.lit(0).cast("long")
    for low, w in part:
        value = F.shiftleft(value, w).bitwiseOR(F.shiftrightunsigned(fp, low).bitwiseAND(F.lit((1 << w) - 1).cast("long")))
    return F.shiftrightunsigned(value, drop)


def _search(pdf: pd.DataFrame) -> pd.DataFrame:
    """Links of one bucket, or of one pair of its chunks, as (a, b) with b the smallest code that a hangs together with."""
    fp, side = pdf["fp"].to_numpy().astype(np.int64).view(np.uint64), pdf["side"].to_numpy()
    if side.any() and not side.all():
        x, y = fp[side == 0], fp[side == 1]
        all_, links = np.concatenate([x, y]), forest(x, y)
    else:
        all_, links = fp, forest(fp)
    return stars(all_.view(np.int64), links)


def links(codes: DataFrame, chunk: int = CHUNK, *, blocks: int | None = None) -> DataFrame:
    """(a, b): spanning links between distinct codes (one column, fp)."""
    n = codes.count()
    parts = _parts(blocks or blocks_for(n))
    keyed = codes.select("fp", F.explode(F.array(*[F.struct(F.lit(k).alias("k"), _key(F.col("fp"), part, n).alias("v")) for k, part in enumerate(parts)])).alias("x")).select("fp", "x.k", "x.v")
    hot = keyed.groupBy("k", "v").agg(F.count("*").alias("n")).where(F.col("n") > 1)
    met = stash(keyed.join(hot, ["k", "v"]), "simhash-buckets")
    return bucket_links(met, "fp", chunk, lambda meets: meets.groupBy("k", "v", "lo", "hi").applyInPandas(_search, "a long, b long").distinct())


def bucket_links(met: DataFrame, node: str, chunk: int, search: Callable[[DataFrame], DataFrame], *more: str) -> DataFrame:
    """(a, b): links that join what ``search`` would join if it saw all pairs of each bucket.

    ``met`` (k, v, n, node) are written members of buckets (k, v) of n; ``search`` takes (k, v, lo, hi,
    side, node), one group a pair of chunks, and returns links (a, b).  Columns ``more`` of a member go with it.
    """
    first = stash(search(_opening(met, node, chunk, *more)), "bucket-links")
    large = met.where(F.col("n") > chunk)
    if not large.limit(1).count():
        return first
    label = components(first)
    open_ = _unjoined(large, label, node, chunk, *more)
    return label.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(search(open_))


def _meets(d: DataFrame, node: str, *more: str) -> DataFrame:
    """Rows with their chunk ``own`` in each pair of chunks with one of ``others``: the group is (lo, hi), side tells which of the two it is."""
    d = d.select(node, *more, "k", "v", "own", F.explode("others").alias("other"))
    return d.select(node, *more, "k", "v", F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), (F.col("own") > F.col("other")).cast("int").alias("side"))


def _opening(met: DataFrame, node: str, chunk: int, *more: str) -> DataFrame:
    """Every chunk with itself and with chunk 0: at most three rows a member on average."""
    d = met.withColumn("chunks", F.ceil(F.col("n") / chunk).cast("int"))
    d = d.withColumn("own", F.pmod(F.xxhash64(node), F.col("chunks")).cast("int"))
    return _meets(d.withColumn("others", F.when(F.col("own") == 0, F.expr("sequence(0, chunks - 1)")).otherwise(F.array(F.lit(0), F.col("own")))), node, *more)


def _unjoined(large: DataFrame, label: DataFrame, node: str, chunk: int, *more: str) -> DataFrame:
    """The pairs of chunks that may still join something.

    Members of a bucket's largest component need not meet each other again, so they meet
    only the rest; a bucket that hangs together is left out.
    """
    known = label.select(F.col("node").alias("known"), F.col("root").alias("found"))
    d = stash(large.join(known, F.col(node) == F.col("known"), "left").select(node, *more, "k", "v", F.coalesce("found", node).alias("group")), "bucket-groups")
    sizes = d.groupBy("k", "v", "group").agg(F.count("*").alias("c"))
    tops = sizes.groupBy("k", "v").agg(F.max(F.struct("c", "group")).alias("x"), F.sum("c").alias("n")).where(F.col("n") > F.col("x.c"))
    parts = lambda c: F.ceil(c / chunk).cast("int")
    tops = tops.select("k", "v", F.col("x.group").alias("top"), parts(F.col("n") - F.col("x.c")).alias("rests"), parts(F.col("x.c")).alias("ins"))
    d = d.join(tops, ["k", "v"])
    within = lambda c: F.pmod(F.xxhash64(node), F.col(c)).cast("int")
    inside = F.col("group") == F.col("top")
    d = d.withColumn("own", F.when(inside, F.col("rests") + within("ins")).otherwise(within("rests")))
    return _meets(d.withColumn("others", F.when(inside, F.expr("sequence(0, rests - 1)")).otherwise(F.expr("sequence(0, rests + ins - 1)"))), node, *more)


def stars(node: np.ndarray, links: list[tuple[int, int]]) -> pd.DataFrame:
    """(a, b): each node of a (position, root) forest with the smallest node of its tree, so that buckets that hold the same nodes give the same rows."""
    if not links:
        return pd.DataFrame({"a": [], "b": []}, dtype="int64")
    at, root = np.array(links).T
    least = node.copy()
    np.minimum.at(least, root, node[at])
    every = np.concatenate([at, np.unique(root)])
    a, b = node[every], least[np.concatenate([root, np.unique(root)])]
    return pd.DataFrame({"a": a[a != b], "b": b[a != b]}, dtype="int64")


def components(edges: DataFrame) -> DataFrame:
    """(node, root): smallest node reachable, for every node of the edges.

    Each node hangs on its smallest neighbour below it, and its other neighbours below get an edge to that
    one.  Chains of hung nodes are shortened to their tops; the new edges, between tops now, go the same
    way until none is left.  No join takes the edges of a round: a node gives a row, however many buckets hold it.
    """
    up = edges.where("a <> b").select(F.greatest("a", "b").alias("node"), F.least("a", "b").alias("below")).distinct()
    label = None
    while True:
        up = stash(up.withColumn("root", F.min("below").over(Window.partitionBy("node"))), "component-edges")
        hung = _tops(up.where("below = root").select("node", "root"))
        label = hung if label is None else stash(_moved(label, "root", hung).unionByName(hung), "component-labels")
        up = up.where("below <> root").select(F.col("below").alias("node"), F.col("root").alias("below")).distinct()
        up = _moved(_moved(up, "node", hung), "below", hung).where("node <> below")
        up = stash(up.select(F.greatest("node", "below").alias("node"), F.least("node", "below").alias("below")).distinct(), "component-edges")
        if not up.limit(1).count():
            return label.unionByName(label.select(F.col("root").alias("node"), "root").distinct())


def _moved(d: DataFrame, column: str, label: DataFrame) -> DataFrame:
    """``column`` of d replaced by its root where it has one in (node, root)."""
    to = label.select(F.col("node").alias("via"), F.col("root").alias("far"))
    return d.join(to, d[column] == to["via"], "left").withColumn(column, F.coalesce("far", column)).drop("via", "far")


def _tops(label: DataFrame) -> DataFrame:
    """(node, root) in which no root has a root of its own; each pass halves the way up.

    Only the distinct roots that hang themselves are looked up, so few rows go to the many nodes of a root.
    """
    while True:
        tops = label.select(F.col("root").alias("top")).distinct()
        hanging = stash(label.join(tops, label["node"] == tops["top"], "left_semi"), "component-hanging")
        n = hanging.count()
        if not n:
            return label
        label = stash(_moved(label, "root", small_side(hanging, n, MAX_HANGING)), "component-labels")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, text_key, fp, root, component_id: one row per document row."""
    d = stash(fingerprints(docs.select("doc_id", "text")), "simhash")
    codes = stash(d.groupBy("fp").agg(F.min("doc_id").alias("first")), "simhash-codes")
    roots = components(stash(links(codes.select("fp")), "simhash-links"))
    named = codes.join(roots, codes["fp"] == roots["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    named = stash(named, "simhash-roots")
    least = named.groupBy("root").agg(F.min("first").alias("component_id"))
    return d.join(named.select("fp", "root").join(least, "root"), "fp").select("doc_id", "text_key", "fp", "root", "component_id")


def keep_one(docs: DataFrame, groups: DataFrame | None = None) -> DataFrame:
    """One document of each component, its columns untouched: the smallest id (null last), then the smallest text hash.

    ``groups`` (doc_id, text_key, root) are the components, those of ``near_duplicates`` if not given.

    The join and the removal of repeated rows share one partitioning, so texts move once.
    Names that begin with ``__keep_`` are reserved.
    """
    rank = F.struct(F.coalesce("doc_id", F.lit(9223372036854775807)).alias("__keep_id"), F.col("text_key").alias("__keep_key"))
    best = (near_duplicates(docs) if groups is None else groups).groupBy("root").agg(F.min(rank).alias("b")).select("b.*")
    keyed = docs.withColumns({"__keep_id": F.coalesce(F.col("doc_id").cast("long"), F.lit(9223372036854775807)), "__keep_key": F.xxhash64("text")})
    return keyed.join(best, ["__keep_id", "__keep_key"], "left_semi").dropDuplicates(["__keep_id", "__keep_key"]).drop("__keep_id", "__keep_key")


def op9_gray_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"))
    return d.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
