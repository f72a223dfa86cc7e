"""The corpus pipeline stage by stage against brute force, and the registration of the queries."""

import itertools
import re
from collections import Counter

import corpus_pipeline
import numpy as np
from pyspark.sql import functions as F

import __spark_entry__
from finegrain.llm import decontaminate, mixing, nearcopies, neardup, quality

SF = "/root/testdata/sf0.001"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages(spark, docs):
    y = spark.read.parquet(f"{SF}/labels.parquet")
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    before = docs
    for name, stage in corpus_pipeline.STAGES:
        after = stage(spark, before, SF).cache()
        was, now = {r["doc_id"]: r for r in before.collect()}, {r["doc_id"]: r for r in after.collect()}
        if name == "quality":
            good = {r["doc_id"] for r in quality.classify(docs, quality.fit(docs, y)).collect() if r["predicted"] == 1}
            assert set(now) == good and after.columns == COLUMNS and len(good) < len(was)
        elif name == "lines":
            assert set(now) == set(was) and after.columns == COLUMNS
        elif name == "near_copies":
            # The rule of stages: five words and similarity 0.8 (operator 9's query has its own distance).
            sets, first = {i: brute_sets(r["text"]) for i, r in was.items()}, {}
            for i in sorted(was):
                same = [j for j in sorted(was) if sets[j] == sets[i] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
                groups = {first.get(j, j) for j in same}
                first = {k: min(groups) if v in groups else v for k, v in {**first, **{j: min(groups) for j in same}}.items()}
            assert set(now) == {first[i] for i in was} and after.columns == COLUMNS and len(now) < len(was)
        elif name == "benchmark":
            bad = {r["doc_id"] for r in decontaminate.contamination(before, bench).collect() if r["contaminated"]}
            assert set(now) == set(was) - bad and bad and after.columns == COLUMNS
        else:
            assert set(now) == set(was) and {i: r["taken"] for i, r in now.items()} == {r["doc_id"]: r["taken"] for r in mixing.mix(before).collect()}
        before = after
    assert Counter(map(tuple, corpus_pipeline.run(spark, SF).collect())) == Counter(map(tuple, before.collect()))


def test_stages_on_edges(spark, edge, nothing):
    for start in (edge, nothing):
        d = start.select(*COLUMNS)
        for _, stage in corpus_pipeline.STAGES:
            d = stage(spark, d, SF).cache()
            d.count()


def test_stages_with_clashing_columns(spark, edge):
    """Extra columns named like inner ones change no stage's rows."""
    inner = ("gone", "k_id", "k_text", "text_key", "bad_id", "n_removed", "site", "doc", "first", "fp", "root", "size", "part", "rate", "ws", "score")
    wide = edge.withColumns({name: F.lit("x") for name in inner})
    for _, stage in corpus_pipeline.STAGES:
        plain, more = stage(spark, edge.select(*COLUMNS), SF), stage(spark, wide, SF)
        assert more.columns == plain.columns and Counter(map(tuple, more.collect())) == Counter(map(tuple, plain.collect()))


def test_benchmark_stage_keeps_clean_rows_of_a_shared_id(spark):
    passage = spark.read.parquet(f"{SF}/benchmark.parquet").where("size(split(text, ' ')) > 20").first()["text"]
    rows = [(None, "nothing to see here", "en", "a", 19), (None, passage, "en", "a", 9), (1, passage, "en", "a", 9), (1, "clean words only", "en", "a", 16)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    left = dict(corpus_pipeline.STAGES)["benchmark"](spark, docs, SF).collect()
    assert sorted(r["text"] for r in left) == ["clean words only", "nothing to see here"]


def test_registered():
    names = list(__spark_entry__.queries())
    assert [n for n in range(1, 11) if sum(x.startswith(f"op{n}_") for x in names) != 1] == [] and "pipeline" in names


def brute_sets(text):
    ws = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(ws[i : i + 5]) for i in range(max(1, len(ws) - 4))} if ws else set()


def test_near_copies_equal_brute_force_jaccard(spark, docs, edge, monkeypatch):
    """The groups are those of exact Jaccard >= 0.8 on five-word shingles, also where fingerprints are far apart."""
    monkeypatch.setattr(nearcopies.links, "__defaults__", (3,))
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").union(edge.select("doc_id", "text")).collect()]
    base = [f"w{i}" for i in range(60)]
    rows += [(9000 + k, " ".join([*base[: 60 - k], *(f"x{k}y{i}" for i in range(k))])) for k in range(8)]
    sets = [brute_sets(t) for _, t in rows]
    up = list(range(len(rows)))
    root = lambda i: i if up[i] == i else root(up[i])
    for a, b in itertools.combinations(range(len(rows)), 2):
        if (sets[a] == sets[b] or len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])) and root(a) != root(b):
            up[max(root(a), root(b))] = min(root(a), root(b))
    d = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = nearcopies.near_copies(d)
    sizes = lambda it: sorted(Counter(it).values())
    assert sizes(r["root"] for r in got.collect()) == sizes(root(i) for i in range(len(rows)))
    whole = d.selectExpr("doc_id", "text", "'en' AS lang", "'a' AS source", "0L AS n_chars")
    kept = {r["doc_id"] for r in dict(corpus_pipeline.STAGES)["near_copies"](spark, whole, SF).collect()}
    assert 9000 in kept and not kept & set(range(9001, 9007))


def test_near_copies_come_from_blocks_of_fingerprints(spark):
    """Operator 9's steps find pairs at similarity 0.8: fingerprints of one set, blocks that nearly every such pair shares, and the index inside a bucket."""
    rng = np.random.default_rng(3)
    # Sets with common, own and other shingles, all at a similarity of 0.8.
    for common, own, other in ((800, 100, 100), (80, 10, 10), (8, 1, 1), (4, 0, 1), (8, 0, 2)):
        pairs = [np.split(rng.integers(0, 1 << 64, common + own + other, dtype=np.uint64), [common, common + own]) for _ in range(300)]
        a, b = [np.array([nearcopies.wide_simhash(np.concatenate([p[0], p[i]])) for p in pairs]) for i in (1, 2)]
        assert [int(x[0]) for x in a] == [neardup.simhash(np.concatenate(p[:2])) for p in pairs]
        short = common + own + other <= nearcopies.SHORT
        bits = np.bitwise_count(a[:, :2] ^ b[:, :2]).sum(axis=1)
        assert (bits > (nearcopies.SHORT_NEAR if short else nearcopies.NEAR)).mean() < 0.01
        for width in (4, 9, 12):
            number = nearcopies.blocks_for(width, nearcopies.FLIP) + (nearcopies.blocks_for(width, nearcopies.SHORT_FLIP) if short else 0)
            assert (nearcopies.block_values(a, width, number) == nearcopies.block_values(b, width, number)).any(axis=1).mean() > 0.99
    assert len(set(map(tuple, nearcopies.blocks(9, 42).tolist()))) == 42


def test_near_copies_without_short_texts(spark, monkeypatch):
    """Rows of which none is a short set have no further blocks, and no error."""
    monkeypatch.setattr(nearcopies, "BUCKET", 8)
    texts = [" ".join(f"t{i // 2}w{j}" for j in range(40 + i % 2)) for i in range(40)]
    got = nearcopies.near_copies(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert sorted(Counter(r["root"] for r in got).values()) == [2] * 20


def test_near_copies_in_small_buckets_and_chunks(spark, docs, monkeypatch):
    """Many blocks, or buckets cut into chunks, give the groups that one bucket gives."""
    base = [f"w{i}" for i in range(60)]
    rows = [(9000 + k, " ".join([*base[: 60 - k], *(f"x{k}y{i}" for i in range(k))])) for k in range(8)]
    rows += [(9100 + k, f"one two three four five six seven {' '.join(map(str, range(8, 9 + k)))}") for k in range(12)]
    d = docs.select("doc_id", "text").union(spark.createDataFrame(rows, "doc_id long, text string"))
    groups = lambda: sorted(sorted(r["ids"]) for r in nearcopies.near_copies(d).groupBy("root").agg(F.collect_list("doc_id").alias("ids")).collect())
    one = groups()
    assert any(set(range(9000, 9007)) <= set(g) for g in one) and any({9104, 9105} <= set(g) for g in one)
    monkeypatch.setattr(nearcopies, "BUCKET", 8)
    assert nearcopies.block_width(200) == 4 and groups() == one
    monkeypatch.setattr(nearcopies.clusters, "__defaults__", (5,))
    assert groups() == one


def test_lines_stage_removes_short_lines(spark):
    rows = [(i, f"All rights reserved.\nown text {i}\n\nMenu", "en", f"s{i}", 0) for i in range(8)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = {r["doc_id"]: r["text"] for r in dict(corpus_pipeline.STAGES)["lines"](spark, docs, SF).collect()}
    assert got == {0: rows[0][1]} | {i: f"own text {i}\n" for i in range(1, 8)}
