"""Quality classifier on pooled random-indexing vectors (operator 5).

Each unit (a frequent word, or the shape of any other word) has a sparse random index
vector; its word vector is the sum of the index vectors of its neighbours, normalised.
Vocabulary and word vectors come from all documents: words are counted by an aggregate, and
every task sums the neighbours' index vectors of its texts to one row a unit, which a second
aggregate adds up.  A document is the mean of its units' vectors with four ratios of the
text, and a two-layer network gives the probability of label 1, calibrated by one
temperature on rows that the network was not fitted to.

The network is fitted on at most TRAIN_ROWS labelled rows (the smallest hashes of doc_id), of
folds other than 0, of which only the pooled vectors reach the driver; scores cover every
whole text.  Labels, lang, source and doc_id are never inputs of a score.

Defined cases: null counts as the empty text, whose vector is zero and which is scored
like any other; null ids fall in fold 0; rows with a null label are not learnt from; of
repeated ids the smallest label and the text with the smallest hash count; with no labelled
rows every score is 0.5, with labels of one kind it is that label; ids that are no whole
numbers are an error; extra columns are dropped on entry.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.llm.common import fold, most_frequent, sampled, stash, table

TRAIN_ROWS, DIM, NONZERO, SPAN, VOCABULARY, SHAPES, HIDDEN = 4000, 48, 4, 2, 8192, 1024, 24
CUT = 0.3
#: A frequent word occurs so often at least; tokens whose neighbours a task counts at once.
LEAST, CHUNK = 5, 1_000_000
#: Distinct words whose unit a worker remembers before it starts anew.
REMEMBERED = 400_000


class _Shape(dict):
    def __missing__(self, c: int) -> str:
        ch = chr(c)
        self[c] = out = "X" if ch.isupper() else "x" if ch.isalpha() else "d" if ch.isdigit() else ch
        return out


_RUN = re.compile(r"(.)\1+", re.S)


def shape(word: str, table_: _Shape = _Shape()) -> str:  # noqa: B008
    return _RUN.sub(r"\1", word.translate(table_))


def word_key(word: str) -> int:
    v = xxhash.xxh64_intdigest(word.encode("utf-8", "surrogatepass"), 5)
    return v - (1 << 64) if v >= 1 << 63 else v


class Units(dict):
    """word -> unit number; a dictionary that fills itself.  ``frequent`` are the keys of the frequent words."""

    def __init__(self, frequent: list[int]):
        super().__init__()
        self.rows = {k: i for i, k in enumerate(frequent)}

    def __missing__(self, word: str) -> int:
        if len(self) > REMEMBERED:
            self.clear()
        out = self.rows.get(word_key(word), -1)
        if out < 0:
            out = len(self.rows) + hash_of(shape(word)) % SHAPES
        self[word] = out
        return out


def hash_of(s: str) -> int:
    return zlib.crc32(s.encode("utf-8", "surrogatepass"))


def pooled(text: str | None, units: Units, vectors: np.ndarray) -> np.ndarray:
    """The document's features."""
    ws = (text or "").split()
    out = np.zeros(vectors.shape[1] + 4, dtype=np.float64)
    if not ws:
        return out
    ids = np.fromiter(map(units.__getitem__, ws), dtype=np.int64, count=len(ws))
    counts = np.bincount(ids, minlength=len(vectors))
    used = np.flatnonzero(counts)
    out[:-4] = counts[used] @ vectors[used] / len(ws)
    head = ws[:-1]
    lines = [x for x in text.split("\n") if x.strip()]
    out[-4:] = (np.log1p(len(ws)) / 10, len(set(ws)) / len(ws), sum(map(str.__eq__, head, ws[1:])) / len(ws), len(set(lines)) / max(len(lines), 1))
    return out


def index_vectors(units: int, dim: int = DIM, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Of each unit: the places of its NONZERO entries, and their signs."""
    rng = np.random.default_rng(seed)
    spots = np.argsort(rng.random((units, dim)), axis=1)[:, :NONZERO]
    return spots, rng.choice(np.array([-1, 1]), (units, NONZERO))


def neighbour_sums(flat: np.ndarray, units: int, dim: int = DIM, span: int = SPAN) -> np.ndarray:
    """(units, dim): for each unit the summed index vectors of its neighbours in ``flat``, whose number ``units`` separates texts."""
    spots, signs = index_vectors(units, dim)
    # A negative and a positive counter for each place, and one that separators fall into.
    code = np.vstack([2 * spots + (signs > 0), np.full((1, NONZERO), 2 * dim)])
    width, total = 2 * dim + 1, np.zeros((units + 1) * (2 * dim + 1), dtype=np.int64)
    for d in range(1, span + 1):
        for here, there in ((flat[d:], flat[:-d]), (flat[:-d], flat[d:])):
            for k in range(NONZERO):
                total += np.bincount(here * width + code[there, k], minlength=len(total))
    both = total.reshape(units + 1, width)[:units, : 2 * dim].reshape(units, dim, 2)
    return both[:, :, 1] - both[:, :, 0]


def vocabulary(docs: DataFrame, most: int = VOCABULARY) -> list[int]:
    """Keys of the most frequent words of all documents, at most ``most``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found: Counter = Counter()
            for t in b.column("text"):
                found.update((t.as_py() or "").split())
            yield pa.RecordBatch.from_arrays([pa.array([word_key(w) for w in found], pa.int64()), pa.array(list(found.values()), pa.int64())], names=["h", "c"])

    counts = docs.select("text").mapInArrow(run, "h long, c long").groupBy("h").agg(F.sum("c").alias("c")).where(F.col("c") >= LEAST)
    return [r["h"] for r in most_frequent(stash(counts, "quality-words"), most)]


def word_vectors(docs: DataFrame, frequent: list[int]) -> np.ndarray:
    """Vectors of all units from the neighbours in all documents, scaled to unit length."""
    size, names = len(frequent) + SHAPES, [f"s{k}" for k in range(DIM)]
    shared = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        units, total, held, n, gap = Units(shared.value), np.zeros((size, DIM), dtype=np.int64), [], 0, np.full(SPAN, size)
        for b in batches:
            for t in b.column("text"):
                ws = (t.as_py() or "").split()
                held += [np.fromiter(map(units.__getitem__, ws), dtype=np.int64, count=len(ws)), gap]
                n += len(ws)
                if n >= CHUNK:
                    total += neighbour_sums(np.concatenate(held), size)
                    held, n = [], 0
        if n:
            total += neighbour_sums(np.concatenate(held), size)
        used = np.flatnonzero(total.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(used), *[pa.array(total[used, k]) for k in range(DIM)]], names=["unit", *names])

    parts = docs.select("text").mapInArrow(run, "unit long, " + ", ".join(f"{x} long" for x in names))
    spots, signs = index_vectors(size)
    sums = np.zeros((size, DIM))
    np.put_along_axis(sums, spots, 0.5 * signs, axis=1)
    for r in parts.groupBy("unit").agg(*[F.sum(x).alias(x) for x in names]).collect():  # one row a unit
        sums[r["unit"]] += np.array(r[1:], dtype=float)
    norm = np.linalg.norm(sums, axis=1, keepdims=True)
    return (sums / np.where(norm > 0, norm, 1)).astype(np.float32)


class Network:
    """Two layers, tanh then logistic, fitted by Adam on the weighted log loss."""

    def __init__(self, x: np.ndarray, y: np.ndarray, hidden: int = HIDDEN, epochs: int = 60, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.mean, self.scale = x.mean(axis=0), x.std(axis=0) + 1e-6
        part = rng.random(len(y)) < 0.85 if len(y) > 40 else np.ones(len(y), dtype=bool)
        z = (x - self.mean) / self.scale
        self.w = [rng.normal(0, 1 / np.sqrt(z.shape[1]), (z.shape[1], hidden)), np.zeros(hidden), rng.normal(0, 1 / np.sqrt(hidden), hidden), np.zeros(1)]
        m, v, t = [np.zeros_like(p) for p in self.w], [np.zeros_like(p) for p in self.w], 0
        a, b = z[part], y[part].astype(float)
        for _ in range(epochs):
            order = rng.permutation(len(b))
            for lo in range(0, len(b), 64):
                i = order[lo : lo + 64]
                h = np.tanh(a[i] @ self.w[0] + self.w[1])
                d = (1 / (1 + np.exp(-(h @ self.w[2] + self.w[3]))) - b[i]) / len(i)
                dh = np.outer(d, self.w[2]) * (1 - h * h)
                grads, t = [a[i].T @ dh + 1e-4 * self.w[0], dh.sum(axis=0), h.T @ d + 1e-4 * self.w[2], np.array([d.sum()])], t + 1
                for k, g in enumerate(grads):
                    m[k], v[k] = 0.9 * m[k] + 0.1 * g, 0.999 * v[k] + 0.001 * g * g
                    self.w[k] = self.w[k] - 0.01 * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
        self.temperature = 1.0
        held = ~part if (~part).any() else part
        raw, truth = self.logit(x[held]), y[held]
        temps = np.geomspace(0.25, 8, 61)
        loss = [np.mean(np.logaddexp(0, np.where(truth > 0, -raw, raw) / k)) for k in temps]
        self.temperature = float(temps[int(np.argmin(loss))])

    def logit(self, x: np.ndarray) -> np.ndarray:
        h = np.tanh((x - self.mean) / self.scale @ self.w[0] + self.w[1])
        return (h @ self.w[2] + self.w[3]) / self.temperature

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logit(x), -60, 60)))


class Model:
    """What a worker needs to score texts."""

    def __init__(self, frequent: list[int], vectors: np.ndarray):
        self.frequent, self.vectors, self.network, self.constant = frequent, vectors, None, 0.5

    def learn(self, x: np.ndarray, y: list[int]) -> Model:
        self.network = Network(x, np.array(y)) if len(set(y)) == 2 else None
        self.constant = float(y[0]) if y else 0.5
        return self

    def pooled(self, texts: list[str | None], units: Units) -> np.ndarray:
        return np.array([pooled(t, units, self.vectors) for t in texts])

    def scores(self, texts: list[str | None], units: Units) -> np.ndarray:
        if self.network is None or not texts:
            return np.full(len(texts), self.constant)
        return self.network.score(self.pooled(texts, units))


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", rows: int = TRAIN_ROWS) -> Model:
    """Word vectors from all documents; the network learns from at most ``rows`` labelled rows of folds 1 to 4."""
    frequent = vocabulary(docs)
    model = Model(frequent, word_vectors(docs, frequent))
    known = labels.where(F.col(label).isNotNull() & (fold("doc_id") != 0)).groupBy(F.col("doc_id").alias("k")).agg(F.min(F.col(label).cast("int")).alias("y"))
    known = sampled(known, F.col("k"), 2 * rows).orderBy(F.xxhash64("k"), "k").limit(rows)
    got = docs.select("doc_id", "text").join(F.broadcast(known), F.col("doc_id") == F.col("k")).select("k", "y", F.xxhash64("text").alias("text_key"), "text")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        units = Units(shared.value.frequent)
        for b in batches:
            x = shared.value.pooled([t.as_py() for t in b.column("text")], units)
            yield pa.RecordBatch.from_arrays([b.column("k"), b.column("y"), b.column("text_key"), pa.array(list(x), pa.list_(pa.float64()))], names=["k", "y", "text_key", "x"])

    kind = got.schema["k"].dataType.simpleString()
    each = got.mapInArrow(run, f"k {kind}, y int, text_key long, x array<double>")
    each = sorted(each.groupBy("k").agg(F.min("y").alias("y"), F.min_by("x", "text_key").alias("x")).collect(), key=lambda r: r["k"])  # at most ``rows``
    return model.learn(np.array([r["x"] for r in each]), [r["y"] for r in each])


def classify(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted: one row per document row."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        units = Units(m.frequent)
        for b in batches:
            s = np.round(m.scores([t.as_py() for t in b.column("text")], units), 9)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array(s, pa.float64()), pa.array((s >= CUT).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (fold("doc_id") == 0).alias("held_out"), "text")
    return d.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs without the rows that the classifier rejects, columns as they were."""
    model = fit(docs, labels)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        units = Units(shared.value.frequent)
        for b in batches:
            s = shared.value.scores([t.as_py() for t in b.column("text")], units)
            yield b.filter(pa.array(np.round(s, 9) >= CUT))

    return docs.mapInArrow(run, docs.schema)


def op5_quality_ri(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return classify(docs, fit(docs, table(spark, sf_dir, "labels", "doc_id", "quality")))
