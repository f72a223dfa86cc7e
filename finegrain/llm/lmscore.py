"""Language-model scoring of whole documents (operator 6).

Counts of all training tokens give the unigram base.  The model is a gated recurrent network
over the most frequent words with one symbol for all other words; such a word is
then spelled out by its smoothed share among the other words, so the model is a
distribution over open vocabulary.  Every text is turned into symbols once (two bytes a
token, written to the shared folder); training and scoring both read those.  Shards of the
training documents, whose number grows with the corpus, each fit the network by truncated
back-propagation from the same start, and their weights are averaged on the executors;
every training document is in one shard, whole, counts cover them all and scores every whole
text.

The frequent words are a bounded table (COMMON) that travels to the workers.  Rarer words
leave as hashes and meet their counts in one join, in which no key is frequent by
construction.

Defined cases: null counts as the empty text (its only token is the end); null ids fall in
fold 0; repeated rows are learnt and scored each, and dealt to shards each for itself, so a
key or a text that fills the corpus fills no shard; with no training row the counts are zero;
ids that are no whole numbers are an error; extra columns are dropped on entry.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.llm import gru
from finegrain.llm.common import LOWER_BYTES, fold, most_frequent, stash, table

COMMON, HELD = 65_536, 1
#: Training documents a shard.
SHARD = 800
MERGE = 16
#: Bytes of text, or of symbols, that a worker turns over at once.
CHUNK_BYTES = 8_000_000
END_KEY = -1
_HALF = math.log10(0.5)


def _signed(v: int) -> int:
    return v - (1 << 64) if v >= 1 << 63 else v


def key_of(word: bytes) -> int:
    return _signed(xxhash.xxh64_intdigest(word, 42))


def token_bytes(text: bytes | None) -> list[bytes]:
    return (text or b"").translate(LOWER_BYTES).split()


def token_counts(docs: DataFrame) -> DataFrame:
    """(h, c): how often each token occurs in the training documents, the end included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found: Counter = Counter()
            for cell in b.column("text").cast(pa.binary()):
                found.update(token_bytes(cell.as_py()))
            keys = np.fromiter(map(key_of, found), dtype=np.int64, count=len(found))
            yield pa.RecordBatch.from_arrays([pa.array(np.append(keys, END_KEY)), pa.array(np.append(np.fromiter(found.values(), dtype=np.int64, count=len(found)), b.num_rows))], names=["h", "c"])

    return docs.where(fold("doc_id") != HELD).select("text").mapInArrow(run, "h long, c long").groupBy("h").agg(F.sum("c").alias("c")).where("c > 0")


class Lexicon:
    """The bounded table of frequent words with symbols of the network, and the corpus totals."""

    def __init__(self, top: list[tuple[int, int]], n: int, v: int, end: int):
        words = [(h, c) for h, c in top if h != END_KEY]
        self.n, self.v, self.end_count = n, v, end
        inside = words[: gru.SYMBOLS - gru.WIDTH - 1]
        self.rest_n, self.rest_v = n - end - sum(c for _, c in inside), v - (end > 0) - len(inside)
        # Nearly half of all tokens are other words: that symbol has a class to itself.
        self.other, self.end = 0, gru.SYMBOLS - 1
        self.counts = np.full(gru.SYMBOLS, gru.UNUSED)
        self.counts[self.other], self.counts[self.end] = max(self.rest_n, 0), end
        self.counts[gru.WIDTH : gru.WIDTH + len(inside)] = [c for _, c in inside]
        place = {h: gru.WIDTH + i for i, (h, _) in enumerate(inside)}
        self.row = {h: i for i, (h, _) in enumerate(words)}
        self.symbol = np.array([place.get(h, self.other) for h, _ in words] + [self.other], dtype=np.int16)
        self.log_count = np.array([math.log10(c + 0.5) for _, c in words] + [0.0])

    def base_floor(self) -> float:
        return math.log10(self.n + 0.5 * (self.v + 1))

    def rest_floor(self) -> float:
        return math.log10(max(self.rest_n, 0) + 0.5 * (max(self.rest_v, 0) + 1))


class Codes(dict):
    """word -> row of the lexicon; a rarer word gives -1 and leaves its hash in ``rare``."""

    def __init__(self, lexicon: Lexicon):
        super().__init__()
        self.row, self.rare = lexicon.row, []

    def __missing__(self, word: bytes) -> int:
        h = key_of(word)
        out = self.row.get(h, -1)
        if out < 0:
            self.rare.append(h)
        else:
            self[word] = out
        return out


def _encode(text: bytes | None, codes: Codes) -> tuple[np.ndarray, list[int]]:
    """Rows of all words, and the hashes of the rare ones in order."""
    ws = token_bytes(text)
    codes.rare = []
    return np.fromiter(map(codes.__getitem__, ws), dtype=np.int64, count=len(ws)), codes.rare


def chunks(size: np.ndarray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Runs of rows with ``most`` bytes in all, or one larger row."""
    total, lo = np.cumsum(size), 0
    while lo < len(size):
        hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + most, side="right")))
        yield lo, hi
        lo = hi


def _lengths(column: pa.Array) -> np.ndarray:
    return pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)


def encoded(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """Written: each document's symbols, the sums over its common words, the hashes of its rare words."""
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex = shared.value
        codes = Codes(lex)
        for b in batches:
            text = b.column("text").cast(pa.binary())
            for lo, hi in chunks(_lengths(text)):
                rows = []
                for i in range(lo, hi):
                    code, rare = _encode(text[i].as_py(), codes)
                    common, symbols = code[code >= 0], lex.symbol[code]
                    logs, far = lex.log_count[common], len(rare) * _HALF
                    other = float(logs[lex.symbol[common] == lex.other].sum())
                    rows.append((
                        len(code) + 1, len(common) + int(lex.end_count > 0),
                        float(logs.sum()) + math.log10(lex.end_count + 0.5) - (len(code) + 1) * lex.base_floor() + far,
                        other - int((symbols == lex.other).sum()) * lex.rest_floor() + far, symbols.tobytes(), rare))
                part, kinds = b.slice(lo, hi - lo), (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.binary(), pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), part.column("held_out"), *[pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)]],
                    names=["doc_id", "held_out", "n_tokens", "n_known", "base_score", "spelled", "symbols", "rare"])

    d = docs.select("doc_id", (fold("doc_id") == HELD).alias("held_out"), "text")
    d = d.mapInArrow(run, "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, spelled double, symbols binary, rare array<long>")
    return stash(d.withColumn("row", F.monotonically_increasing_id()), "lm-encoded")


def training_shards(docs: DataFrame) -> tuple[DataFrame, int]:
    """``docs`` (a written table) without the held-out fold and with a shard for every row, and the number of shards."""
    d = docs.where(fold("doc_id") != HELD)
    shards = max(1, round(d.count() / SHARD))
    return d.withColumn("shard", F.pmod(F.xxhash64(F.monotonically_increasing_id(), F.lit("shard")), F.lit(shards)).cast("int")), shards


def train_network(coded: DataFrame, lexicon: Lexicon) -> bytes:
    """Weights averaged over shards; every merge step takes MERGE of them on an executor."""
    dealt, shards = training_shards(coded.select("doc_id", "row", "symbols"))
    start = gru.initial(lexicon.counts)
    shared = coded.sparkSession.sparkContext.broadcast((lexicon.end, gru.pack(start)))
    schema = "shard int, weight double, data binary"

    def fit(group: pd.DataFrame) -> pd.DataFrame:
        end, data = shared.value
        texts = [np.frombuffer(x, dtype=np.int16) for x in group.sort_values("row")["symbols"]]
        p, _ = gru.train(texts, gru.unpack(data), end)
        return pd.DataFrame({"shard": group["shard"].iloc[:1].to_numpy(), "weight": [float(sum(map(len, texts)) + len(texts))], "data": [gru.pack(p)]})

    def merge(group: pd.DataFrame) -> pd.DataFrame:
        w = group["weight"].to_numpy()
        mean = sum(np.frombuffer(x, dtype=np.float32).astype(float) * k for x, k in zip(group["data"], w, strict=True)) / w.sum()
        return pd.DataFrame({"shard": [int(group["shard"].iloc[0]) // MERGE], "weight": [w.sum()], "data": [mean.astype(np.float32).tobytes()]})

    fitted = stash(dealt.select("row", "symbols", "shard").groupBy("shard").applyInPandas(fit, schema), "lm-shards")
    while shards > 1:
        shards = -(-shards // MERGE)
        fitted = fitted.groupBy(F.floor(F.col("shard") / MERGE).alias("g")).applyInPandas(lambda g: merge(g.sort_values("shard")), schema)
    got = fitted.select("data").first()
    return bytes(got[0]) if got else gru.pack(start)


def likelihoods(coded: DataFrame, lexicon: Lexicon, weights: bytes) -> DataFrame:
    """``coded`` with score, the network's log10 probability of the symbols and of the other words' spelling."""
    shared = coded.sparkSession.sparkContext.broadcast((lexicon.end, weights))
    d = coded.drop("rare")
    kept = [c for c in d.columns if c not in ("symbols", "spelled")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end, data = shared.value
        p = gru.unpack(data)
        for b in batches:
            for lo, hi in chunks(_lengths(b.column("symbols"))):
                part = b.slice(lo, hi - lo)
                lp = gru.score([np.frombuffer(x.as_py(), dtype=np.int16) for x in part.column("symbols")], p, end) / math.log(10)
                yield pa.RecordBatch.from_arrays([*[part.column(c) for c in kept], pa.array(lp + part.column("spelled").to_numpy(zero_copy_only=False))], names=[*kept, "score"])

    return d.mapInArrow(run, ", ".join(f"{c} {d.schema[c].dataType.simpleString()}" for c in kept) + ", score double")


def score(docs: DataFrame) -> DataFrame:
    """The contract's columns, one row per document row."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    counts = stash(token_counts(docs), "lm-counts")
    n, v = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    end = counts.where(F.col("h") == END_KEY).first()
    top = [(r["h"], r["c"]) for r in most_frequent(counts, COMMON)]
    lexicon = Lexicon(top, n, v, end["c"] if end else 0)
    coded = encoded(docs, lexicon)
    d = likelihoods(coded, lexicon, train_network(coded, lexicon))
    rare = coded.select("row", F.explode("rare").alias("h")).join(counts, "h").groupBy("row").agg(F.count("*").alias("k"), F.sum(F.log10(F.col("c") + 0.5) - _HALF).alias("s"))
    add = lambda c: F.round(F.col(c) + F.coalesce("s", F.lit(0.0)), 6).alias(c)
    return d.join(rare, "row", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("n_known") + F.coalesce("k", F.lit(0))).alias("n_known"), F.lit(n).cast("long").alias("train_tokens"), add("base_score"), add("score"))


def op6_gru_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents", "doc_id", "text"))
