"""The training-data operators against brute force, and on the defined edge cases."""

import hashlib
import itertools
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from pyspark.sql import functions as F
from pyspark.sql.classic.dataframe import DataFrame

from finegrain.llm import decontaminate, fixity, gru, licences, linefreq, linespread, lmscore, mixing, neardup, quality, secrets

SF = "/root/testdata/sf0.001"
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SPACE = re.compile(r"[^\x20\x09-\x0D]+")
LETTER = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def held(i):
    return 0 if i is None else zlib.crc32(str(i).encode()) % 5


# ---- 1 fixity


def test_fixity_finds_exactly_the_damaged_records(spark):
    rows = fixity.op1_merkle_fixity(spark, SF).collect()
    pages = {r["page_id"]: r for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    assert len(rows) == len(pages)
    want = {i for i, r in pages.items() if int(hashlib.md5(str(i).encode()).hexdigest()[:8], 16) % 97 == 5 and r["html"]}
    assert {r["record_id"] for r in rows if r["corrupt"]} == want and want
    for r in rows:
        p = pages[r["record_id"]]
        body = (p["html"] or "").encode()
        head = f"WARC/1.1\r\nWARC-Type: response\r\nWARC-Target-URI: {p['url']}\r\nWARC-Record-ID: {p['page_id']}\r\nContent-Length: {len(body)}\r\n\r\n".encode()
        assert r["digest"] == hashlib.sha256(head + body).hexdigest()
        assert r["stop"] - r["start"] == len(head) + len(body) + 4
    by = defaultdict(list)
    for r in sorted(rows, key=lambda r: r["ordinal"]):
        by[r["file_id"]].append(r)
    assert all(a["stop"] == b["start"] for f in by.values() for a, b in itertools.pairwise(f))


def test_fixity_root_and_edges(spark):
    make = lambda rows: spark.createDataFrame(rows, "page_id long, url string, html string, html_b string, level int")
    rows = [(1, None, "a", "a", 0), (1, None, "a", "a", 0), (None, "u", None, None, None), (None, None, "x" * 100_000, "y", 1), (700, "u", "", None, 2)]
    out = fixity.audit(fixity.records(make(rows), "page_id", "url", "html", "html_b"))
    assert sorted(r["corrupt"] for r in out.collect()) == [False] * 4 + [True]
    assert fixity.audit(fixity.records(make([]), "page_id", "url", "html", "html_b")).count() == 0
    tops = []
    for payload in ("html", "html_b", "html"):
        recs = fixity.records(make(rows), "page_id", "url", payload)
        tops.append(fixity.replica_root(fixity.build_tree(fixity.leaf_level(recs), 2)[-1]).first()[0])
    assert tops[0] == tops[2] != tops[1]


def test_fixity_of_two_tables(spark):
    """Lost, added, damaged and shifted records of a replica that has its own offsets, and hashes of the tree's nodes by hand."""
    make = lambda rows: fixity.records(spark.createDataFrame(rows, "page_id long, url string, html string"), "page_id", "url", "html")
    first = [(i, f"u{i}", f"text {i}") for i in range(600)] + [(40, "u", "twin"), (None, None, "loose"), (None, None, "other loose")]
    second = [r if r[0] != 300 else (300, "u300", "text 3OO") for r in first if r[0] != 20 and r[2] != "loose"] + [(9000, "u", "new"), (None, None, "Loose")]
    rows = fixity.compare(make(first), make(second)).collect()
    by = {s: sorted((r["record_id"] if r["record_id"] is not None else -1) for r in rows if r["status"] == s) for s in ("lost", "added", "corrupt", "moved", "same")}
    assert by["lost"] == [-1, 20] and by["added"] == [-1, 9000] and by["corrupt"] == [300]
    assert set(by["moved"]) == set(range(21, 256)) and len(by["moved"]) == 236 and sum(map(len, by.values())) == len(first) + 2
    assert all((r["start"], r["ordinal"]) != (r["start_b"], r["ordinal_b"]) and r["digest"] == r["digest_b"] for r in rows if r["status"] == "moved")
    equal = fixity.compare(make(first), make(first[::-1]))
    assert {r["status"] for r in equal.collect()} == {"same"} and "FullOuter" not in equal._jdf.queryExecution().toString()
    assert {r["status"] for r in fixity.compare(make(first[:3]), make([])).collect()} == {"lost"}
    # Node hashes of one file against hashlib.
    recs = make(first[:40])
    level = [hashlib.sha256(f"{r['digest']}:{r['start']}:{r['stop']}".encode()).hexdigest() for r in sorted(recs.collect(), key=lambda r: r["ordinal"])]
    for tree in fixity.build_tree(fixity.leaf_level(recs), 2):
        assert [r["hash"] for r in sorted(tree.collect(), key=lambda r: r["node"])] == level
        level = [hashlib.sha256(",".join(level[k : k + 16]).encode()).hexdigest() for k in range(0, len(level), 16)]


def test_fixity_orders_many_equal_records(spark, monkeypatch):
    monkeypatch.setattr(fixity, "COPIES", 7)
    d = spark.range(200).selectExpr("CAST(3 AS LONG) AS page_id", "'u' AS url", "CASE WHEN id % 4 = 0 THEN concat('t', id) ELSE 'same' END AS html")
    rows = sorted(fixity.records(d, "page_id", "url", "html").collect(), key=lambda r: r["ordinal"])
    assert [r["ordinal"] for r in rows] == [r["copy"] for r in rows] == list(range(200)) and rows[0]["start"] == 0
    assert all(a["stop"] == b["start"] and a["digest"] <= b["digest"] for a, b in itertools.pairwise(rows))


# ---- 2 decontamination


def brute_contamination(docs, items):
    wins = {}
    for i, t in items:
        ws = LETTER.findall((t or "").translate(LOW))
        n = min(10, len(ws))
        for a in range(len(ws) - n + 1 if ws else 0):
            wins.setdefault(tuple(ws[a : a + n]), set()).add(i)
    out = []
    for d, t in docs:
        ws, hit, ids = LETTER.findall((t or "").translate(LOW)), set(), set()
        for n in {len(w) for w in wins}:
            for a in range(len(ws) - n + 1):
                if (got := wins.get(tuple(ws[a : a + n]))) is not None:
                    hit.update(range(a, a + n))
                    ids |= {str(i) for i in got if i is not None}
        out.append((d, len(ws), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=repr)


@pytest.mark.parametrize("limit", [50_000, 0])
def test_decontamination_equals_brute_force(spark, docs, edge, monkeypatch, limit):
    monkeypatch.setattr(decontaminate, "MAX_PRINTS", limit)
    bench = spark.read.parquet(f"{SF}/benchmark.parquet").select("item_id", "text")
    extra = spark.createDataFrame([(901, "Beta GAMMA delta"), (902, "zeta"), (903, None), (904, ""), (None, "one"), (905, "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda"), (905, "theta iota")], "item_id long, text string")
    items = bench.union(extra)
    d = docs.select("doc_id", "text").union(edge.select("doc_id", "text"))
    got = sorted((tuple(r) for r in decontaminate.contamination(d, items).collect()), key=repr)
    assert got == brute_contamination([tuple(r) for r in d.collect()], [tuple(r) for r in items.collect()])


def test_decontamination_empty(spark, nothing, edge):
    bench = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.contamination(nothing, bench).count() == 0
    assert not any(r["contaminated"] for r in decontaminate.contamination(edge, bench).collect())


# ---- 3 secrets


def brute_secrets(t):
    t = t or ""
    a = re.compile(r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    s = [(m.start(), 0, "assign", m.end()) for m in a.finditer(t) if len(m[2]) >= 12]
    s += [(m.start(), 1, "access", m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 18]
    s += [(m.start(), 2, "hex", m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 16]
    return ",".join(f"{k}:{x}:{y}" for x, _, k, y in sorted(s))


def test_secrets_base_and_added_spans(spark, docs, edge):
    d = docs.select("doc_id", "text").union(edge.select("doc_id", "text"))
    field = secrets.fit(docs)
    rows = secrets.scan(d, field).collect()
    texts = Counter((r["doc_id"], hashlib.sha256(brute_secrets(r["text"]).encode()).hexdigest()) for r in d.collect())
    assert Counter((r["doc_id"], r["base_sha256"]) for r in rows) == texts
    for r in rows:
        kinds = Counter(s.split(":")[0] for s in r["spans"].split(",") if s)
        assert (kinds["assign"], kinds["access"], kinds["hex"], kinds["crf"]) == (r["n_assign"], r["n_access"], r["n_hex"], r["n_crf"])
    assert secrets.scan(docs.limit(0), field).count() == 0


def test_field_learns_its_labels(docs):
    texts = [r["text"] or "" for r in docs.collect()]
    data = [x for t in texts for x in secrets.labelled(t)]
    field = secrets.Field().fit(data)
    good = sum(field.decode(f) == y for f, y in data)
    assert good >= 0.95 * len(data) and any(secrets.B in y for _, y in data)


def test_viterbi_equals_enumeration():
    rng = np.random.default_rng(1)
    f = secrets.Field()
    f.emit, f.move = rng.normal(size=f.emit.shape), rng.normal(size=(3, 3))
    feats = [[int(x) for x in rng.integers(0, secrets.N_FEATURES, 11)] for _ in range(5)]
    s, m = f.scores(np.array(feats)), f.moves()
    value = lambda y: sum(s[k, v] for k, v in enumerate(y)) + sum(m[a, b] for a, b in itertools.pairwise((secrets.O, *y, secrets.O)))
    assert tuple(f.decode(feats)) == max(itertools.product(range(3), repeat=5), key=value)


def test_field_gradient():
    rng = np.random.default_rng(2)
    f = secrets.Field()
    f.emit, f.move = rng.normal(size=f.emit.shape) * 0.3, rng.normal(size=(3, 3)) * 0.3
    feats, y = rng.integers(0, secrets.N_FEATURES, (4, 3, 14)), np.array([[0, 1, 2], [2, 0, 1], [2, 2, 2], [0, 0, 2]])

    def loglik():
        s, m, total = f.scores(feats), f.moves(), 0.0
        for r in range(4):
            value = lambda p, r=r: sum(s[r, k, v] for k, v in enumerate(p)) + sum(m[a, b] for a, b in itertools.pairwise((2, *p, 2)))
            total += value(tuple(y[r])) - math.log(sum(math.exp(value(p)) for p in itertools.product(range(3), repeat=3)))
        return total

    e, mv = f._gradient(feats, y)
    for arr, g, at in ((f.emit, e, (int(feats[0, 1, 4]), 1)), (f.move, mv, (0, 1)), (f.move, mv, (2, 2)), (f.move, mv, (2, 0))):
        old = arr[at]
        arr[at] = old + 1e-5
        up = loglik()
        arr[at] = old - 1e-5
        down = loglik()
        arr[at] = old
        assert abs((up - down) / 2e-5 - g[at]) < 1e-4


def test_field_gradient_with_padding():
    """Padding changes nothing: the gradient of lines padded together is the sum of theirs alone."""
    rng = np.random.default_rng(9)
    f = secrets.Field()
    f.emit, f.move = rng.normal(size=f.emit.shape) * 0.3, rng.normal(size=(3, 3)) * 0.3
    feats, y, last = rng.integers(0, secrets.N_FEATURES, (3, 5, 14)), np.array([[0, 1, 1, 2, 2], [2, 0, 1, 0, 2], [0, 2, 2, 2, 2]]), np.array([3, 4, 0])
    parts = [f._gradient(feats[k : k + 1, : n + 1], y[k : k + 1, : n + 1]) for k, n in enumerate(last)]
    got = f._gradient(feats, y, last)
    for j in range(2):
        assert got[j] == pytest.approx(sum(p[j] for p in parts), abs=1e-9)


def test_field_decodes_lines_and_finds_forms_it_never_saw(spark):
    """Whole lines are decoded, transitions change tags, and secrets of withheld forms in unseen lines are found and little else."""
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    field = secrets.fit(d)
    import random

    rng, lines = random.Random(5), []
    for r in spark.read.parquet("/root/testdata/sf0.1/documents.parquet").where("doc_id >= 5000 AND doc_id < 5400").collect():
        lines += [x for x in (r["text"] or "").split("\n") if 5 < x.count(" ") < 60][:1]
    hit = found = wanted = changed = 0
    lengths = []
    for line in lines:
        text, [(a, b)] = secrets.planted(line, rng, secrets.HELD)
        spans = [s for s in field.spans(text) if not any(x[1] < s[2] and s[1] < x[2] for x in secrets.base_spans(text))]
        base = any(x[1] < b and a < x[2] for x in secrets.base_spans(text))
        if not base:
            wanted, hit = wanted + 1, hit + any(s[1] < b and a < s[2] for s in spans)
            found += len(spans)
        for _, feats in secrets.segments(text):
            lengths.append(len(feats))
            alone = field.scores(np.array(feats)).argmax(axis=1).tolist()
            changed += alone != field.decode(feats)
    print("recall", hit / wanted, "precision", hit / max(found, 1), "of", wanted, "lines changed by transitions", changed, "median length", sorted(lengths)[len(lengths) // 2])
    assert wanted > 200 and hit >= 0.8 * wanted and hit >= 0.8 * found
    assert sorted(lengths)[len(lengths) // 2] > 5 and changed > 0


# ---- 4 mixing


def brute_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: (1, 2, 3)[i % 3] for i, s in enumerate(names)}
    total, full = sum(sizes.values()), set()
    while True:
        free = [s for s in names if s not in full]
        rest = total - sum(3 * sizes[s] for s in full)
        share = {s: w[s] * rest / sum(w[x] for x in free) for s in free}
        over = [s for s in free if share[s] > 3 * sizes[s]]
        if not over:
            return share | {s: 3 * sizes[s] for s in full}
        full |= set(over)


@pytest.mark.parametrize("which", ["docs", "edge"])
def test_mix_meets_targets(request, which):
    d = request.getfixturevalue(which)
    rows = mixing.mix(d).collect()
    want = Counter()
    for r in d.collect():
        want[r["source"]] += len(SPACE.findall(r["text"] or ""))
    goal, taken = brute_targets(want), Counter()
    assert len(rows) == d.count()
    for r in rows:
        assert r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"] and r["source_size"] == want[r["source"]]
        assert r["target"] == pytest.approx(goal[r["source"]])
        taken[r["source"]] += r["taken"]
    least = defaultdict(lambda: math.inf)
    for r in rows:
        if r["size"]:
            least[r["source"]] = min(least[r["source"]], r["size"])
    if which == "docs":
        for s, t in goal.items():
            assert abs(taken[s] - t) <= max(least[s], 0.01 * t)
    assert mixing.expand(mixing.mix(d)).count() == sum(r["copies"] for r in rows)
    again = mixing.mix(d.repartition(5)).collect()
    assert Counter((r["doc_id"], r["taken"]) for r in again) == Counter((r["doc_id"], r["taken"]) for r in rows)


def test_mix_empty(nothing):
    assert mixing.mix(nothing).count() == 0


def test_dual_newton():
    rates = mixing.dual_rates(np.array([10.0, 4.0, 0.0, 7.0]), np.array([5.0, 12.0, 3.0, 0.0]))
    assert rates == pytest.approx([0.5, 3.0, 0.0, 0.0])


@pytest.mark.parametrize("share", [0.01, 0.4, 1.0, 1.3, 2.2, 2.99, 3.0])
def test_document_rates_are_tilted_by_size(share):
    """The optimality conditions: the tokens are met, and log rates below the bound are one multiplier times the size."""
    size, n = np.array([0, 1, 3, 40, 500, 20_000]), np.array([5, 10, 4, 300, 70, 2])
    rates = mixing.document_rates(size, n, share * float(size @ n))
    assert (rates * size) @ n == pytest.approx(share * float(size @ n), rel=1e-9) and rates.max() <= 3 + 1e-9
    inside = (size > 0) & (rates < 3 - 1e-9) & (rates > 1e-300)
    tilt = np.log(rates[inside]) / size[inside]
    assert tilt == pytest.approx(np.full(len(tilt), tilt[:1].sum()), rel=1e-6, abs=1e-12)
    assert share in (1.0, 3.0) or len(set(rates.tolist())) > 2


def test_mix_rates_differ_by_document(docs):
    rows = [r for r in mixing.mix(docs).collect() if r["size"] and 0.05 < r["target"] / r["source_size"] < 0.95]
    assert rows and all(len({r["rate"] for r in rows if r["source"] == s}) > 1 for s in {r["source"] for r in rows})


def coupled_objective(theta, size, sid, band, n, want, goal_band, ridge, free, cap):
    """The coupled dual and its gradient, densely, over every document count."""
    a, b = theta[: len(want)], theta[len(want) :]
    u = np.where(free[sid], size * (a[sid] + b[band]), cap)
    rate = np.exp(np.minimum(u, cap))
    value = (n * np.where(u < cap, rate, np.exp(cap) * (1 + u - cap)))[free[sid]].sum()
    tok = n * size * rate
    fixed = np.bincount(band[~free[sid]], weights=tok[~free[sid]], minlength=len(b))
    g_a = np.where(free, np.bincount(sid, weights=tok, minlength=len(want)) - want, 0.0)
    g_b = np.bincount(band, weights=tok, minlength=len(b)) - goal_band + ridge * b
    return value + 0.5 * ridge @ (b * b) - want[free] @ a[free] - (goal_band - fixed) @ b, np.concatenate([g_a, g_b])


def test_coupled_dual_equals_dense_solver(spark):
    """The distributed Newton iterations reach the optimum that damped dense steps on all unknowns reach."""
    rng = np.random.default_rng(8)
    n_cells, most = 400, 3
    sid, size, n = rng.integers(0, 5, n_cells), rng.integers(1, 3000, n_cells), rng.integers(1, 9, n_cells)
    band = mixing.band_numbers(size)
    have = np.bincount(sid, weights=size * n, minlength=5)
    want = have * np.array([0.4, 1.3, 0.8, 3.0, 1.1])
    cells = spark.createDataFrame([(int(a), int(b), int(c), int(d), 0.0) for a, b, c, d in zip(sid, size, band, n, strict=True)], "sid int, size long, band int, n long, dual double")
    goal = [{"source_size": h, "target": w} for h, w in zip(have, want, strict=True)]
    alpha, beta, path = mixing.balance(cells, goal, most)
    assert path == sorted(path, reverse=True) and len(path) > 2 and np.ptp(beta) > 0
    tokens, bent = np.bincount(band, weights=n * size, minlength=mixing.BANDS), np.bincount(band, weights=n * size * size, minlength=mixing.BANDS)
    args = (size, sid, band, n, want, tokens * want.sum() / tokens.sum(), np.maximum(mixing.SLACK * bent, 1e-9), want < 2.99 * have, math.log(most))
    theta = np.concatenate([alpha, beta])
    value, grad = coupled_objective(theta, *args)
    assert np.abs(grad).max() < 1e-5 * want.max() and value == pytest.approx(path[-1], rel=1e-9)
    dense = np.zeros(5 + mixing.BANDS)
    for _ in range(200):
        v, g = coupled_objective(dense, *args)
        hess = np.array([(coupled_objective(dense + 1e-7 * e, *args)[1] - g) / 1e-7 for e in np.eye(len(dense))])
        step = -np.linalg.lstsq(hess + 1e-6 * np.eye(len(dense)), g, rcond=None)[0]
        t = 1.0
        while t > 1e-9 and not coupled_objective(dense + t * step, *args)[0] < v:
            t /= 2
        if t <= 1e-9:
            break
        dense = dense + t * step
    rate = lambda th: np.exp(np.minimum(np.where(args[7][sid], size * (th[:5][sid] + th[5:][band]), args[8]), args[8]))
    assert rate(theta) == pytest.approx(rate(dense), rel=1e-3, abs=1e-4)


def test_mix_keeps_length_bands_nearer_than_sources_alone(docs):
    """The bands' constraints act: with them the mix's length profile is nearer to the corpus's than with sources alone."""
    def miss(rows):
        size, copies = np.array([r["size"] for r in rows]), np.array([r["rate"] for r in rows])
        band = mixing.band_numbers(size)
        have, got = np.bincount(band, weights=size, minlength=mixing.BANDS), np.bincount(band, weights=size * copies, minlength=mixing.BANDS)
        return np.abs(got / got.sum() - have / have.sum()).sum()

    assert miss(mixing.mix(docs).collect()) < 0.5 * miss(mixing.mix(docs, slack=1e9).collect())


# ---- 5 quality


def test_quality_held_out(spark):
    d, y = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    rows = quality.classify(d, quality.fit(d, y)).collect()
    truth = {r["doc_id"]: r["quality"] for r in y.collect()}
    assert len(rows) == d.count() and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.3) for r in rows)
    assert all(r["held_out"] == (held(r["doc_id"]) == 0) for r in rows)
    test = [(truth[r["doc_id"]], r["predicted"]) for r in rows if r["held_out"] and r["doc_id"] in truth]
    assert sum(a == b for a, b in test) >= 0.95 * len(test)


def test_word_vectors_come_from_all_documents(spark, docs):
    """Counts and neighbour sums equal plain loops over every text, whatever the partitions; the vectors follow."""
    frequent = quality.vocabulary(docs)
    counts = Counter(w for r in docs.collect() for w in r["text"].split())
    want = sorted(((quality.word_key(w), c) for w, c in counts.items() if c >= quality.LEAST), key=lambda x: (-x[1], x[0]))[: quality.VOCABULARY]
    assert frequent == [k for k, _ in want] == quality.vocabulary(docs.repartition(7))
    units, size = quality.Units(frequent), len(frequent) + quality.SHAPES
    spots, signs = quality.index_vectors(size)
    index = np.zeros((size, quality.DIM))
    np.put_along_axis(index, spots, signs.astype(float), axis=1)
    sums = 0.5 * index
    for r in docs.collect():
        ids = [units[w] for w in r["text"].split()]
        for i, a in enumerate(ids):
            for j in range(max(0, i - 2), min(len(ids), i + 3)):
                if i != j:
                    sums[a] += index[ids[j]]
    norm = np.linalg.norm(sums, axis=1, keepdims=True)
    got = quality.word_vectors(docs.repartition(5), frequent)
    assert got == pytest.approx(sums / np.where(norm > 0, norm, 1), abs=1e-5)


def test_quality_ranks_held_out_documents(spark):
    """Most labels are 1, so rank and calibration are held as well: area under the curve and log loss against the base rate's."""
    d, y = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    truth = {r["doc_id"]: r["quality"] for r in y.collect()}
    test = [(r["score"], truth[r["doc_id"]]) for r in quality.classify(d, quality.fit(d, y)).collect() if r["held_out"] and r["doc_id"] in truth]
    ones, zeros = [s for s, t in test if t], [s for s, t in test if not t]
    area = sum((a > b) + 0.5 * (a == b) for a in ones for b in zeros) / (len(ones) * len(zeros))
    loss = -np.mean([math.log(max(s if t else 1 - s, 1e-9)) for s, t in test])
    rate = len(ones) / len(test)
    base = -(rate * math.log(rate) + (1 - rate) * math.log(1 - rate))
    print("area", area, "log loss", loss, "base", base)
    assert area > 0.97 and loss < 0.5 * base


def test_quality_edges(spark, docs, edge, nothing):
    y = spark.read.parquet(f"{SF}/labels.parquet")
    model = quality.fit(docs, y)
    rows = quality.classify(edge, model).collect()
    assert len(rows) == edge.count() and all(r["score"] is not None for r in rows)
    assert quality.classify(nothing, model).count() == 0
    none = quality.fit(docs, y.limit(0))
    assert {r["score"] for r in quality.classify(edge, none).collect()} == {0.5}
    assert quality.keep_good(edge, y).columns == edge.columns


# ---- 6 language model


def brute_base(rows):
    toks = lambda t: [*SPACE.findall((t or "").translate(LOW)), None]
    c = Counter(w for d, t in rows if held(d) != 1 for w in toks(t))
    n, v = sum(c.values()), len(c)
    for d, t in rows:
        ws = toks(t)
        yield d, held(d) == 1, len(ws), sum(c[w] > 0 for w in ws), n, sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws)


def test_lm_base_equals_brute_force_and_model_beats_it(docs, edge):
    d = docs.select("doc_id", "text").union(edge.select("doc_id", "text"))
    rows = lmscore.score(d).collect()
    key = lambda r: (r[0] is None, r[0] or 0, r[2], round(r[5], 2))
    got = sorted((tuple(r)[:6] for r in rows), key=key)
    want = sorted(brute_base([tuple(r) for r in d.collect()]), key=key)
    assert [g[:5] for g in got] == [w[:5] for w in want]
    assert [g[5] for g in got] == pytest.approx([w[5] for w in want], abs=1e-4)
    test = [r for r in rows if r["held_out"]]
    assert sum(r["score"] for r in test) > sum(r["base_score"] for r in test) and all(r["score"] < 0 for r in rows)
    assert lmscore.score(docs.limit(0)).count() == 0


def test_lm_learns_from_every_training_document(spark):
    d = spark.range(40_000).select(F.col("id").alias("doc_id"), F.lit("a b").alias("text"))
    dealt, shards = lmscore.training_shards(d)
    want = d.where(lmscore.fold("doc_id") != 1).count()
    assert dealt.count() == want == dealt.select("doc_id").distinct().count() and dealt.select("shard").distinct().count() == shards == round(want / 800)


def test_lm_layout_keeps_every_token_of_whole_documents(monkeypatch):
    """Streams hold every token once, a document's tokens in order and unbroken up to the piece length."""
    monkeypatch.setattr(gru, "PIECE", 50)
    rng = np.random.default_rng(6)
    docs = [rng.integers(0, 90, n).astype(np.int16) for n in (0, 1, 7, 400, 33, 49, 50, 51, 20, 20)]
    flows = gru.lay_out(docs, 99, 4)
    pieces = [tuple(np.append(d, 99)[a : a + 50].tolist()) for d in docs for a in range(0, len(d) + 1, 50)]
    assert sum(map(len, flows)) == sum(len(d) + 1 for d in docs) and 1 < len(flows) <= 4
    text = [",".join(map(str, f.tolist())) for f in flows]
    assert all(any(",".join(map(str, p)) in f for f in text) for p in pieces)
    p = gru.initial(np.ones(gru.SYMBOLS))
    assert gru.train(docs[:1], p, 99)[1] > 0 and gru.train([], p, 99)[1] == 0


def test_lm_memory_follows_tokens_not_rows_times_longest():
    """One long text beside hundreds of short ones is scored within a few times the bytes of its symbols."""
    import tracemalloc

    rng = np.random.default_rng(7)
    docs = [rng.integers(0, 90, 60_000).astype(np.int16), *[rng.integers(0, 90, 5).astype(np.int16) for _ in range(1500)]]
    p = gru.initial(np.ones(gru.SYMBOLS))
    tracemalloc.start()
    got = gru.score(docs, p, 99)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.isfinite(got).all() and peak < 60e6  # rows times the longest in bytes: 180e6 in the symbols' two bytes alone


def test_most_frequent_keys_are_bounded(spark):
    """All keys above some count, never more than asked for, nearly as many as there is room for; everything where there is room."""
    from finegrain.llm.common import most_frequent, sampled

    rows = [(k, 1 + 5000 // (k + 1)) for k in range(3000)]
    d = spark.createDataFrame(rows, "h long, c long").repartition(5)
    want = sorted(rows, key=lambda r: (-r[1], r[0]))
    for most in (10, 300, 5000):
        got = [(r["h"], r["c"]) for r in most_frequent(d, most)]
        assert got == want[: len(got)] and min(most, 3000) * 0.5 <= len(got) <= most
    assert most_frequent(d.limit(0), 5) == [] and sampled(d, d["h"], 5000).count() == 3000 and 150 < sampled(d, d["h"], 300).count() < 600


def test_gru_gradient_and_distribution():
    rng = np.random.default_rng(3)
    p = {k: v.astype(np.float64) for k, v in gru.initial(rng.integers(1, 50, gru.SYMBOLS).astype(float)).items()}
    inp, out = rng.integers(0, 100, (4, 3)), rng.integers(0, 100, (4, 3))
    inp[2, 1] = 7
    h = np.zeros((3, gru.HIDDEN))
    loss, grads, _ = gru.window(inp, out, h, p, 7)
    for name, at in (("u", (3, 5)), ("w", (2, 30)), ("embed", (int(inp[1, 0]), 4)), ("c", (2 * gru.HIDDEN + 2,)), ("b", (2,)), ("class_w", (3, 1)), ("place_w", (0, 2, 5)), ("place_b", (1, 3))):
        old = p[name][at]
        p[name][at] = old + 1e-5
        up = gru.window(inp, out, h, p, 7)[0]
        p[name][at] = old - 1e-5
        down = gru.window(inp, out, h, p, 7)[0]
        p[name][at] = old
        assert (up - down) / 2e-5 == pytest.approx(grads[name][at], rel=1e-3, abs=1e-6)
    state = rng.normal(size=(1, gru.HIDDEN))
    assert np.exp(gru.log_probs(np.repeat(state, gru.SYMBOLS, axis=0), np.arange(gru.SYMBOLS), p)).sum() == pytest.approx(1, abs=1e-6)


def test_gru_score_is_windowless():
    rng = np.random.default_rng(4)
    p = gru.initial(rng.integers(1, 50, gru.SYMBOLS).astype(float))
    docs = [rng.integers(0, 99, n) for n in (0, 1, 5, 200, 63, 64, 65)]
    got = gru.score(docs, p, 100)
    for d, g in zip(docs, got, strict=True):
        flow = np.append(d, 100)[:, None]
        assert -gru.window(np.append(100, d)[:, None], flow, np.zeros((1, gru.HIDDEN), np.float32), p, 100)[0] == pytest.approx(g, rel=1e-4)


# ---- 7 line rules and 10 line spread


def test_line_rules_edges(edge, nothing):
    rows = {(r["doc_id"], r["n_words"]): r for r in linefreq.line_rules(edge).collect()}
    assert len(rows) == edge.count() - 1 and linefreq.line_rules(nothing).count() == 0
    assert rows[(6, 30_000)]["n_repeat_words"] == 30_000 and rows[(6, 30_000)]["base_failed"]
    assert rows[(7, 3)]["n_dup_lines"] == 0 and rows[(7, 3)]["word_chars"] == 9


def test_line_rules_reject_depleted(spark):
    shared = "a line that every page of this host carries in the same words again"
    own = lambda i: " ".join(f"w{i}x{k}" for k in range(20))
    rows = [(i, shared if i < 40 else own(i), "h") for i in range(80)] + [(100, shared + "\n" + own(100) + "\n" + own(101), "h"), (200, (shared + " ") * 2, "other")]
    d = spark.createDataFrame([(i, (t + " " + " ".join(f"pad{k}" for k in range(8))) if t == shared else t, s) for i, t, s in rows], "doc_id long, text string, source string")
    got = {r["doc_id"]: r for r in linefreq.line_rules(d).collect()}
    assert not any(got[i]["kept"] for i in range(40)) and all(got[i]["kept"] for i in range(40, 80)) and got[100]["kept"]


def test_line_rules_equal_sql(spark, edge):
    """Query SQL and operator agree on hosts whose documents are depleted, null hosts and ids, repeated rows and repeated lines."""
    import duckdb

    shared = ["a line that every page of this host carries in the same words again", "and another such line at the foot of the page", "All rights reserved"]
    own = lambda i, n: " ".join(f"w{i}x{k}" for k in range(n))
    rows = [(i, "\n".join([*shared, own(i, 2 if i < 30 else 80), shared[2].upper()]), "h" if i < 60 else None) for i in range(100)]
    rows += [(None, f"{shared[0]}\n{own(i, 30)}", None) for i in range(30)] + [(7, rows[7][1], "h"), (None, None, "h"), (300, None, None), (301, "", "h")]
    rows += [(r["doc_id"], r["text"], r["source"]) for r in edge.collect()]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    documents = d.toArrow()  # noqa: F841
    r = duckdb.sql(linefreq.OP7_SQL)
    names = r.columns
    want = Counter(r.fetchall())
    got = linefreq.line_rules(d).select(*names).collect()
    assert Counter(map(tuple, got)) == want
    assert sum(x["n_removed_words"] > 0 and not x["kept"] and not x["base_failed"] for x in got) >= 25
    clean = {x["doc_id"]: x for x in linefreq.without_flagged(d.withColumn("line", F.lit(1))).collect() if x["doc_id"] is not None}
    assert clean[8]["text"] == own(8, 2) and clean[8]["n_removed_lines"] == 4 and clean[301]["text"] == "" and clean[300]["text"] is None


def test_line_spread(spark, edge, nothing):
    line = "the same long line stands on many sites"
    rows = [(i, f"{line.upper() if i % 2 else line}\nown text of document number {i} only", f"s{i}") for i in range(12)]
    rows += [(50 + i, "seen on seven sites but no more", f"s{i % 7}") for i in range(30)] + [(90, "tiny", f"s{i}") for i in range(12)]
    d = spark.createDataFrame([(*r, 5) for r in rows], "doc_id long, text string, source string, n_lines long")
    got = {r["doc_id"]: r["text"] for r in linespread.drop_boilerplate(d).collect()}
    assert got[0].startswith(line) and all(got[i] == f"own text of document number {i} only" for i in range(1, 12))
    assert all(got[50 + i].startswith("seen") for i in range(30)) and got[90] == "tiny"
    out = linespread.drop_boilerplate(edge)
    assert out.count() == edge.count() and Counter(r["text"] for r in out.collect()) == Counter(r["text"] for r in edge.collect())
    assert linespread.drop_boilerplate(nothing).count() == 0


def test_line_spread_at_low_limits(spark):
    """Two sites that share a register are told apart: at a limit of two every such line counts."""
    line = lambda i: f"this is the shared line number {i}"
    rows = [(i, line(i // 2), f"s{i}") for i in range(3000)] + [(9999, "a line of one site that stays alone", "s0")]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r["doc_id"]: r["n_removed"] for r in linespread.drop_boilerplate(d, sites=2).collect()}
    assert got == {i: i % 2 for i in range(3000)} | {9999: 0}


def test_sketch_estimates(spark):
    occ = spark.range(3000).select((F.col("id") % 3).alias("line"), F.lit(1).alias("doc"), F.when(F.col("id") % 3 == 0, F.col("id") % 30).when(F.col("id") % 3 == 1, F.col("id") % 600).otherwise(F.col("id")).cast("string").alias("site"))
    got = {r["line"]: r["sites"] for r in linespread.estimates(linespread.sketches(occ)).collect()}
    assert got == {0: pytest.approx(10, rel=0.2), 1: pytest.approx(200, rel=0.2), 2: pytest.approx(1000, rel=0.25)}


# ---- 8 licences


def test_licences_equal_brute_force(docs, edge, nothing):
    scanner = licences.Scanner(licences.TEMPLATES)
    for r in docs.collect()[:120]:
        lines = [licences.normal_words(x) for x in r["text"].split("\n")]
        best = 0.0
        for i in range(len(lines)):
            for j in range(i, min(i + 8, len(lines))):
                run = licences.bigrams([w for x in lines[i : j + 1] for w in x])
                best = max([best, *(licences.dice(run, t) for t in scanner.templates.values())])
        got = max((h[3] for h in scanner.hits(r["text"])), default=0.0)
        assert got == pytest.approx(best) if best >= licences.THRESHOLD else not got
    rows = licences.scan(docs, None).collect()
    assert any(r["n_hits"] for r in rows) and licences.scan(edge).count() == edge.count() and licences.scan(nothing).count() == 0
    for name, text in licences.TEMPLATES.items():
        assert name in [h[2] for h in scanner.hits("Intro words here\n" + text.replace(". ", ".\n") + "\nMore text")]


def test_licences_over_all_runs(docs):
    """Every run of lines of any length against every template, one word a line included: recall of the best value is 1."""
    scanner = licences.Scanner(licences.TEMPLATES)
    ws = licences.TEMPLATES["MIT"].split()
    texts = [licences.TEMPLATES["MIT-permission"].replace(" ", "\n"), "intro\n\n" + "\n".join(" ".join(ws[i : i + 9]) for i in range(0, len(ws), 9)) + "\nMIT"]
    texts += [t for t in sorted((r["text"] for r in docs.collect()), key=len) if "icen" in t and t.count("\n") < 40][:40]
    for text in texts:
        lines, best = [licences.normal_words(x) for x in text.split("\n")], Counter()
        for i in range(len(lines)):
            run = []
            for j in range(i, len(lines)):
                run = run + lines[j]
                if lines[i] and lines[j]:
                    have = licences.bigrams(run)
                    for name, t in scanner.templates.items():
                        best[name] = max(best[name], licences.dice(have, t))
        want = max(best.values(), default=0.0)
        got = scanner.hits(text)
        assert max((h[3] for h in got), default=0.0) == pytest.approx(want if want >= licences.THRESHOLD else 0.0)
    assert scanner.hits(texts[0])[0][2:] == ("MIT-permission", pytest.approx(1.0)) and "MIT" in [h[2] for h in scanner.hits(texts[1])]


# ---- 9 near duplicates


def brute_fingerprint(t):
    ws = SPACE.findall((t or "").translate(LOW))
    if not ws:
        return 0
    hs = [xxhash.xxh64_intdigest(" ".join(ws[i : i + 4]), 42) for i in range(max(1, len(ws) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


@pytest.mark.parametrize("chunk", [1000, 3])
def test_near_duplicates_equal_brute_force(docs, edge, monkeypatch, chunk):
    monkeypatch.setattr(neardup, "CHUNK", chunk)
    monkeypatch.setattr(neardup.links, "__defaults__", (chunk,))
    d = docs.select("doc_id", "text").union(edge.select("doc_id", "text"))
    raw = [(r["doc_id"], brute_fingerprint(r["text"])) for r in d.collect()]
    up = list(range(len(raw)))
    root = lambda i: i if up[i] == i else root(up[i])
    for a, b in itertools.combinations(range(len(raw)), 2):
        if (raw[a][1] ^ raw[b][1]).bit_count() <= 4 and root(a) != root(b):
            up[root(a)] = root(b)
    least = defaultdict(list)
    for i, (k, _) in enumerate(raw):
        least[root(i)] += [k] if k is not None else []
    want = Counter((k, f, min(least[root(i)], default=None)) for i, (k, f) in enumerate(raw))
    got = Counter((r["doc_id"], r["fp"] % (1 << 64), r["component_id"]) for r in neardup.near_duplicates(d).collect())
    assert got == want


def test_gray_index_equals_brute_force():
    rng = np.random.default_rng(5)
    base = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    flips = [np.uint64(sum(1 << int(b) for b in rng.choice(64, k, replace=False))) for k in rng.integers(0, 7, 600)]
    codes = np.unique(base[rng.integers(0, 40, 600)] ^ np.array(flips, dtype=np.uint64))
    got = {(int(a), int(b)) for q, r in neardup.GrayIndex(codes).pairs(codes) for a, b in zip(q, r, strict=True)}
    assert got == {(a, b) for a in range(len(codes)) for b in range(len(codes)) if (int(codes[a]) ^ int(codes[b])).bit_count() <= 4}
    ranks = neardup.gray_rank(np.arange(64, dtype=np.uint64))
    order = np.argsort(ranks)
    assert all((int(a) ^ int(b)).bit_count() == 1 for a, b in itertools.pairwise(order))


@pytest.mark.parametrize("blocks", [5, 6, 7, 8])
def test_links_for_every_number_of_blocks(spark, monkeypatch, blocks):
    """Codes 0 to 6 bits from a few bases, keys of full width: the components equal brute force."""
    monkeypatch.setattr(neardup, "BUCKET", 1)
    rng = np.random.default_rng(blocks)
    base = [int(x) for x in rng.integers(-(1 << 63), 1 << 63, 12)]
    codes = {b for b in base}
    for b in base:
        for k in rng.integers(1, 7, 20):
            codes.add(b ^ sum(1 << int(i) for i in rng.choice(63, k, replace=False)))
    codes = sorted(codes)
    up = list(range(len(codes)))
    root = lambda i: i if up[i] == i else root(up[i])
    for i, j in itertools.combinations(range(len(codes)), 2):
        if ((codes[i] ^ codes[j]) % (1 << 64)).bit_count() <= 4:
            up[max(root(i), root(j))] = min(root(i), root(j))
    df = spark.createDataFrame([(c,) for c in codes], "fp long")
    got = {r["node"]: r["root"] for r in neardup.components(neardup.links(df, blocks=blocks)).collect()}
    assert [got.get(c, c) for c in codes] == [codes[root(i)] for i in range(len(codes))]


def test_large_group_of_copies_is_searched_once(spark):
    """A bucket whose members hang together costs three rows a member at most; strays meet all of it, and chains over chunks join."""
    one = [1 << i for i in range(40)]
    met = spark.createDataFrame([(0, 0, 40, c) for c in one], "k int, v long, n long, fp long")
    assert neardup._opening(met, "fp", 5).count() <= 3 * 40
    search = lambda m: m.groupBy("k", "v", "lo", "hi").applyInPandas(neardup._search, "a long, b long").distinct()
    label = neardup.components(search(neardup._opening(met, "fp", 5)))
    assert label.select("root").distinct().count() == 1 and neardup._unjoined(met, label, "fp", 5).count() == 0
    # 40 codes 2 bits apart, ten chained from one of them in steps of 4 bits, and a pair of their own.
    chain, far = [1], [((1 << 62) - 1) ^ (1 << k) for k in (50, 51)]
    for k in range(10):
        chain.append(chain[-1] | (0xF << (4 * k + 8)))
    codes = sorted({*one, *chain, *far})
    met = spark.createDataFrame([(0, 0, len(codes), c) for c in codes], "k int, v long, n long, fp long")
    for chunk in (1, 2, 5, 100):
        roots = {r["node"]: r["root"] for r in neardup.components(neardup.bucket_links(met, "fp", chunk, search)).collect()}
        assert len({roots[c] for c in (*one, *chain)}) == 1 and roots[far[0]] == roots[far[1]] != roots[1] and len(roots) == len(codes)


def test_number_of_blocks_grows_slowly():
    chosen = [neardup.blocks_for(10**k) for k in range(13)]
    assert chosen[:7] == [5] * 7 and chosen == sorted(chosen) and chosen[-1] == 8


def test_keep_one_of_each_component(spark, edge):
    far = "quite another text that shares no words with any of the rest here"
    d = edge.union(spark.createDataFrame([(None, far, "en", "z", 1, 1, "r"), (None, far, "en", "z", 1, 1, "r")], edge.schema))
    roots = {r["root"] for r in neardup.near_duplicates(d).collect()}
    kept = neardup.keep_one(d)
    assert kept.columns == d.columns and kept.count() == len(roots)
    assert [r["text"] for r in kept.collect()].count(far) == 1


def _smallest_reachable(edges):
    up = {}
    root = lambda x: x if up.setdefault(x, x) == x else root(up[x])
    for a, b in edges:
        lo, hi = sorted((root(a), root(b)))
        up[hi] = lo
    return {x: root(x) for x in list(up) if any(a != b for a, b in edges if x in (a, b))}


def test_components_of_any_graph(spark):
    """Paths in any order, hubs above and below, loops, repeated and negative ends."""
    rng = np.random.default_rng(11)
    order = rng.permutation(40).tolist()
    graphs = [[(i, i + 1) for i in range(30)], list(itertools.pairwise(order)), [(99, i) for i in range(20)], [(-7, i) for i in range(20)], [(3, 3)], [(i // 2 + 50 * (i % 2), (i + 1) // 2 + 50 * ((i + 1) % 2)) for i in range(40)]]
    graphs += [rng.integers(-n, n, (n, 2)).tolist() for n in (10, 60)]
    for edges in graphs:
        rows = neardup.components(spark.createDataFrame([tuple(map(int, e)) for e in edges] * 2, "a long, b long")).collect()
        got = {r["node"]: r["root"] for r in rows}
        assert got == _smallest_reachable(edges) and len(rows) == len(got)


def test_components_join_nodes_not_edges(spark, monkeypatch):
    """A group that many buckets hold, each under its own smallest member, makes rows by its members, not by members and buckets."""
    rng, members, join, made = np.random.default_rng(5), 80, DataFrame.join, []

    def counted(*args, **kwargs):
        out = join(*args, **kwargs)
        made.append(out.count())
        return out

    monkeypatch.setattr(DataFrame, "join", counted)
    edges = set()
    for _ in range(40):
        some = np.sort(rng.permutation(members)[: members // 2]).tolist()
        edges |= {(x, some[0]) for x in some[1:]} | {(x, some[3]) for x in some[4:]}
    assert len(edges) > 8 * members
    label = neardup.components(spark.createDataFrame(list(edges), "a long, b long"))
    assert {(r["node"], r["root"]) for r in label.collect()} == {(i, 0) for i in range(members)}
    assert max(made) <= 2 * members


def test_bucket_links_name_the_smallest_member():
    """Buckets that hold the same nodes in another order give the same links, which fall together."""
    node = np.array([9, 4, 7, -2, 5, 8])
    got = neardup.stars(node, [(1, 0), (3, 0), (5, 4)])
    assert set(zip(got["a"].tolist(), got["b"].tolist(), strict=True)) == {(9, -2), (4, -2), (8, 5)}
    assert len(neardup.stars(node, [])) == 0


def test_near_duplicates_empty(nothing):
    assert neardup.near_duplicates(nothing).count() == 0
    assert neardup.keep_one(nothing).count() == 0
