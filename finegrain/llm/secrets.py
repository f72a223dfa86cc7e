"""Secret scan with a linear-chain conditional random field (operator 3).

Fixed patterns give the base spans.  The field then tags the tokens of whole lines as begin,
inside or outside of a secret from token shape, neighbouring words and file features, and
Viterbi decodes a line's tags together; no token is held to a tag beforehand.  Lines without
any number, trigger word or very long word hold nothing that could be one and are passed over.
Decoded spans that touch no base span are added.

The field learns from at most LINES lines (pieces of WINDOW characters around what is likely)
of at most 2 * TRAIN_ROWS documents, half of them with base spans.  Labels are the base spans
and secrets of further forms (LEARNT: bare passwords, bearer strings, keys in parts, passwords
with symbols) that are planted by rule into ordinary pieces; the forms HELD are never
learnt from and tell how the field does on secrets that no pattern and no example shows.
Decoding covers every whole text.

Defined cases: null counts as the empty text and has no spans; very long texts and lines are
read whole; repeated rows give equal rows; of repeated ids each distinct text is learnt from
once; with no labelled span the planted ones alone are learnt; ids that are no whole numbers
are an error; extra columns are dropped on entry.
"""

from __future__ import annotations

import hashlib
import random
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.llm.common import sampled, table

TRAIN_ROWS, LINES, WINDOW = 1500, 3000, 400
#: Documents searched for base spans, as a multiple of TRAIN_ROWS.
POOL = 100
#: Passes over the lines, at least so many updates, lines of an update, learning rate, ridge.
PASSES, UPDATES, BATCH, RATE, RIDGE = 8, 400, 64, 0.1, 1e-4

#: The patterns of the base spans.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
LEAST_ASSIGN = 12
KINDS = ("assign", "access", "hex", "crf")

_TOKEN = re.compile(r"(?P<key>password|passwd|secret|token|api_?key)|(?P<run>[A-Za-z0-9+/_.\-]+=*)|\S", re.I | re.A)
_LIKELY = re.compile(r"[0-9]|[A-Za-z+/_.\-]{24,}|passw|secret|token|api_?key|bearer|passphrase|pwd|passcode", re.I | re.A)
_LONG = 24
#: Words that announce a secret, beside the trigger words of the patterns.
ANNOUNCE = frozenset(("bearer", "pwd", "passphrase", "passcode", "credential", "credentials", "auth", "login", "key", "pin"))
B, I, O = 0, 1, 2  # noqa: E741

Span = tuple[str, int, int]


def base_spans(text: str) -> list[Span]:
    """Spans of the fixed patterns by start, then kind."""
    out: list[Span] = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_ASSIGN]
    out += [("access", m.start(), m.end()) for m in ACCESS.finditer(text)]
    out += [("hex", m.start(), m.end()) for m in HEX.finditer(text)]
    return sorted(out, key=lambda s: (s[1], KINDS.index(s[0])))


def secret_parts(text: str) -> list[tuple[int, int]]:
    """The secrets alone, without the words that announce them: labels to learn from."""
    return sorted([m.span(2) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_ASSIGN] + [m.span() for p in (ACCESS, HEX) for m in p.finditer(text)])


def told(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def candidate(m: re.Match) -> bool:
    run = m["run"]
    return run is not None and len(run) >= 6 and (len(run) >= _LONG or any(c.isdigit() for c in run))


_SIZES = (8, 12, 16, 20, 32, 40, 64)
_WORDS = 128
#: Feature groups by number of values: bias, shape, size, hex by size, digit share, spread of characters, prefix, own class, neighbours' classes, neighbouring words, file.
_GROUPS = (1, 16, 8, 16, 5, 5, 3, 8, 8, 8, 8, _WORDS, _WORDS, 8)
_START = [sum(_GROUPS[:k]) for k in range(len(_GROUPS))]
N_FEATURES = sum(_GROUPS)


def _class(m: re.Match) -> int:
    """What a token is: announcing word, assignment mark, quote, at-sign, other symbol, candidate, word (0: none)."""
    t = m[0]
    if m["key"] or t.lower() in ANNOUNCE:
        return 1
    if m["run"]:
        return 6 if candidate(m) else 7
    return {"=": 2, ":": 2, '"': 3, "'": 3, "@": 4}.get(t, 5)


def _own(t: str) -> tuple[int, ...]:
    """The values that a token has by itself."""
    lower, upper, digit = any(c.islower() for c in t), any(c.isupper() for c in t), sum(c.isdigit() for c in t)
    other = any(not c.isalnum() for c in t)
    size = sum(len(t) >= s for s in _SIZES)
    hexed = all(c in "0123456789abcdef" for c in t)
    prefix = 1 if t.startswith("AKIA") else 2 if t[:1].isdigit() else 0
    return lower + 2 * upper + 4 * (digit > 0) + 8 * other, size, hexed * 8 + size, min(4, 5 * digit // len(t)), min(4, 5 * len(set(t)) // (len(t) + 1)), prefix


def features(tokens: list[re.Match], file: int) -> list[list[int]]:
    """The feature numbers of every token of a line."""
    kind = [0, 0, *map(_class, tokens), 0]
    # A candidate's own letters tell nothing about its neighbour; its class does.
    word = [0, *[zlib.crc32(m[0].lower().encode("utf-8", "surrogatepass")) % (_WORDS - 1) + 1 if k != 6 else 0 for m, k in zip(tokens, kind[2:], strict=False)], 0]
    out = []
    for i, m in enumerate(tokens):
        values = (0, *_own(m[0]), kind[i + 2], kind[i + 1], kind[i], kind[i + 3], word[i], word[i + 2], file)
        out.append([a + v for a, v in zip(_START, values, strict=True)])
    return out


def segments(text: str) -> list[tuple[list[tuple[int, int]], list[list[int]]]]:
    """All tokens, their places and features, of each line that has a candidate or an announcing word."""
    out, done, file = [], -1, None
    for m in _LIKELY.finditer(text):
        if m.start() < done:
            continue
        a, b = text.rfind("\n", 0, m.start()) + 1, text.find("\n", m.start())
        done = b = len(text) if b < 0 else b
        tokens = list(_TOKEN.finditer(text, a, b))
        if any(x["key"] or (x["run"] and candidate(x)) or x[0].lower() in ANNOUNCE for x in tokens):
            if file is None:
                file = ("=" in text) + 2 * ("@" in text) + 4 * (text.count("\n") * 40 > len(text))
            out.append(([x.span() for x in tokens], features(tokens, file)))
    return out


class Field:
    """Weights of the labels' features and transitions; lines begin and end in state outside."""

    def __init__(self):
        self.emit, self.move = np.zeros((N_FEATURES, 3)), np.zeros((3, 3))

    def scores(self, feats: np.ndarray) -> np.ndarray:
        """(..., length, 3) label scores from (..., length, groups) feature numbers."""
        return self.emit[feats].sum(axis=-2)

    def moves(self) -> np.ndarray:
        m = self.move.copy()
        m[O, I] = -1e4  # inside never follows outside
        return m

    def fit(self, data: list[tuple[list[list[int]], list[int]]], passes: int = PASSES) -> Field:
        """Maximise the conditional likelihood by Adam over batches of lines of similar length."""
        data = sorted((x for x in data if x[1]), key=lambda x: len(x[1]))
        sets = []
        for lo in range(0, len(data), BATCH):
            some = data[lo : lo + BATCH]
            last, long = np.array([len(y) - 1 for _, y in some]), len(some[-1][1])
            f = np.zeros((len(some), long, len(some[0][0][0])), dtype=np.int64)
            y = np.full((len(some), long), O)
            for k, (a, b) in enumerate(some):
                f[k, : len(b)], y[k, : len(b)] = a, b
            sets.append((f, y, last))
        rng, m, v, t = np.random.default_rng(3), [0, 0], [0, 0], 0
        for _ in range(max(passes, -(-UPDATES // max(len(sets), 1))) if sets else 0):
            for k in rng.permutation(len(sets)):
                f, y, last = sets[k]
                grads, n, t = self._gradient(f, y, last), float((last + 1).sum()), t + 1
                fall = RATE / (1 + t / UPDATES)
                for j, (p, g) in enumerate(zip((self.emit, self.move), grads, strict=True)):
                    g = g / n * 8 - RIDGE * p
                    m[j], v[j] = 0.9 * m[j] + 0.1 * g, 0.99 * v[j] + 0.01 * g * g
                    p += fall * (m[j] / (1 - 0.9**t)) / (np.sqrt(v[j] / (1 - 0.99**t)) + 1e-6)
        return self

    def _gradient(self, f: np.ndarray, y: np.ndarray, last: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Of the summed log likelihood; ``last`` is each line's last place, what follows is padding."""
        s, mv = self.scores(f), self.moves()
        size, length = y.shape
        last = np.full(size, length - 1) if last is None else last
        every = np.arange(size)

        def lse(a: np.ndarray, axis: int) -> np.ndarray:
            top = a.max(axis=axis, keepdims=True)
            return np.log(np.exp(a - top).sum(axis=axis)) + top.squeeze(axis)

        fw, bw = np.empty((length, size, 3)), np.empty((length, size, 3))
        fw[0] = s[:, 0] + mv[O]
        for k in range(1, length):
            fw[k] = lse(fw[k - 1][:, :, None] + mv[None], 1) + s[:, k]
        bw[-1] = mv[:, O]
        for k in range(length - 2, -1, -1):
            ahead = lse(mv[None] + (s[:, k + 1] + bw[k + 1])[:, None, :], 2)
            bw[k] = np.where((last <= k)[:, None], mv[:, O][None], ahead)
        z = lse(fw[last, every] + mv[:, O][None], 1)
        live = np.arange(length)[:, None] <= last[None]  # (place, line)
        hot = np.eye(3)
        miss = hot[y.T] - np.exp(np.where(live[:, :, None], fw + bw - z[None, :, None], -np.inf))
        miss = np.where(live[:, :, None], miss, 0.0)
        flat = f.transpose(1, 0, 2).reshape(length * size, -1)
        g_emit = np.stack([np.bincount(flat.ravel(), weights=np.repeat(miss[:, :, c].ravel(), flat.shape[1]), minlength=N_FEATURES) for c in range(3)], axis=1)
        g_move = np.zeros_like(self.move)
        g_move[O] += miss[0].sum(axis=0)
        if length > 1:
            p = fw[:-1, :, :, None] + mv[None, None] + (s.transpose(1, 0, 2)[1:] + bw[1:])[:, :, None, :] - z[None, :, None, None]
            pair = hot[y.T[:-1]][:, :, :, None] * hot[y.T[1:]][:, :, None, :] - np.exp(np.where(live[1:, :, None, None], p, -np.inf))
            g_move += np.where(live[1:, :, None, None], pair, 0.0).sum(axis=(0, 1))
        g_move[:, O] += (hot[y[every, last]] - np.exp(fw[last, every] + mv[:, O][None] - z[:, None])).sum(axis=0)
        return g_emit, g_move

    def decode(self, feats: list[list[int]]) -> list[int]:
        """Viterbi over one line."""
        s, mv = self.scores(np.array(feats)), self.moves()
        best, back = s[0] + mv[O], []
        for k in range(1, len(s)):
            all_ = best[:, None] + mv
            back.append(all_.argmax(axis=0))
            best = all_.max(axis=0) + s[k]
        y = [int((best + mv[:, O]).argmax())]
        for b in reversed(back):
            y.append(int(b[y[-1]]))
        return y[::-1]

    def spans(self, text: str) -> list[Span]:
        out: list[Span] = []
        for places, feats in segments(text):
            for (a, b), y in zip(places, self.decode(feats), strict=True):
                if y == B:
                    out.append(("crf", a, b))
                elif y == I and out:
                    out[-1] = ("crf", out[-1][1], b)
        return out


def labelled(text: str, parts: list[tuple[int, int]] | None = None) -> list[tuple[list[list[int]], list[int]]]:
    """Lines of a text with the labels that its base spans, or the given secrets, give."""
    parts, out = secret_parts(text) if parts is None else parts, []
    for places, feats in segments(text):
        y, held = [], None
        for a, b in places:
            inside = next((p for p in parts if p[0] < b and a < p[1]), None)
            y.append(O if inside is None else I if inside == held and y[-1] != O else B)
            held = inside
        out.append((feats, y))
    return out


_LETTERS = "abcdefghijklmnopqrstuvwxyz"
_MIXED = _LETTERS + _LETTERS.upper() + "0123456789"


def _some(rng: random.Random, chars: str, n: int) -> str:
    return "".join(rng.choice(chars) for _ in range(n))


def _with_symbols(rng: random.Random) -> str:
    return "".join(_some(rng, _MIXED, rng.randint(2, 4)) + c for c in rng.sample("!#$%&*?^~", rng.randint(1, 3))) + _some(rng, _MIXED, rng.randint(1, 4))


#: Forms of secrets that the patterns miss: what comes before, the secret, what comes after.
LEARNT = {
    "bare": lambda r: (r.choice(("password is ", "pwd ", "the password ", "login ")), _some(r, _LETTERS, r.randint(5, 8)) + _some(r, "0123456789", r.randint(2, 4)), ""),
    "bearer": lambda r: (r.choice(("Bearer ", "auth bearer ", "Authorization: Bearer ", "", "")), _some(r, _MIXED + "+/", r.randint(20, 120)) + r.choice(("", "=", "==")), ""),
    "parts": lambda r: (r.choice(("key ", "key: ", "credential ", "secret ", "", "")), "-".join(_some(r, "0123456789ABCDEF", r.choice((4, 5, 8))) for _ in range(4)), ""),
    "symbols": lambda r: (r.choice(("password: ", "pwd: ", "passphrase: ", "password = ")), _with_symbols(r), ""),
    "quoted": lambda r: (r.choice(('token "', 'secret "', 'pwd "')), _some(r, _MIXED, r.randint(8, 11)), '"'),
}
HELD = {
    "three parts": lambda r: (r.choice(("jwt ", "session ", "")), "eyJ" + ".".join(_some(r, _MIXED + "_-", n) for n in (18, 40, 27)), ""),
    "marked": lambda r: (r.choice(("use ", "with ", "")), r.choice(("ghp_", "xoxb-", "glpat-", "sk_live_")) + _some(r, _MIXED, r.randint(20, 36)), ""),
    "passcode": lambda r: (r.choice(("passcode: ", "passcode is ", "pin ")), _with_symbols(r), ""),
}


def planted(line: str, rng: random.Random, forms: dict = LEARNT) -> tuple[str, list[tuple[int, int]]]:
    """The line with one secret of a form between two of its words, and the secret's place."""
    ws = line.split(" ")
    at = rng.randint(0, len(ws))
    before, secret, after = forms[rng.choice(sorted(forms))](rng)
    head = " ".join([*ws[:at], before]) if at else before
    return head + secret + after + "".join(" " + w for w in ws[at:]), [(len(head), len(head) + len(secret))]


def pieces(text: str, window: int = WINDOW) -> list[str]:
    """Pieces of at most ``window`` characters to learn from: around what is likely in each line, and the text's first line."""
    out, done = [text.split("\n", 1)[0][:window]], -1
    for m in _LIKELY.finditer(text):
        if m.start() >= done:
            a, b = text.rfind("\n", 0, m.start()) + 1, text.find("\n", m.start())
            a, b = max(a, m.start() - window // 2), min(len(text) if b < 0 else b, m.start() + window // 2)
            out.append(text[a:b])
            done = b
    return out


def examples(lines: list[str]) -> list[tuple[list[list[int]], list[int]]]:
    """Labelled lines: each as it is, and one in two with a planted secret."""
    out = []
    for k, line in enumerate(lines):
        out += labelled(line)
        if k % 2 == 0:
            text, where = planted(line, random.Random(zlib.crc32(line.encode("utf-8", "surrogatepass")) + k))
            out += labelled(text, sorted({*secret_parts(text), *where}))
    return out


def fit(docs: DataFrame, rows: int = TRAIN_ROWS, lines: int = LINES) -> Field:
    """Learn from ``rows`` documents with base spans and ``rows`` of any kind, the smallest id hashes; ``lines`` of their pieces reach the driver."""
    d = docs.select("doc_id", "text", F.xxhash64("text").alias("text_key"))
    likely = F.col("text").rlike(r"(?i)(password|passwd|secret|token|api_?key)[\"']? *[:=] *[\"']?[A-Za-z0-9+/_.=-]{12}|(?-i)AKIA[A-Z0-9]{14}|[0-9a-f]{16}")
    n = d.count()
    pick = lambda x: x.select(F.col("doc_id").alias("k"), F.col("text_key").alias("t")).orderBy(F.xxhash64("k"), "k", "t").limit(rows)
    some = lambda k: sampled(d, F.col("text_key"), k * rows, n)
    ids = pick(some(POOL).where(likely)).union(pick(some(2))).distinct()
    got = d.join(F.broadcast(ids), F.col("doc_id").eqNullSafe(F.col("k")) & (F.col("text_key") == F.col("t"))).select("text_key", "text").dropDuplicates(["text_key"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([p for t in b.column("text") for p in pieces(t.as_py() or "")], pa.string())], names=["piece"])

    found = got.select("text").mapInArrow(run, "piece string").distinct().orderBy(F.xxhash64("piece"), "piece").limit(lines).collect()
    return Field().fit(examples([r["piece"] for r in found]))


def scan(docs: DataFrame, field: Field) -> DataFrame:
    """One row per document row: counts of the base kinds, their digest, all spans."""
    shared = docs.sparkSession.sparkContext.broadcast(field)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = shared.value
        for b in batches:
            rows = []
            for cell in b.column("text"):
                text = cell.as_py() or ""
                base = base_spans(text)
                extra = [s for s in f.spans(text) if all(s[2] <= x[1] or s[1] >= x[2] for x in base)]
                n = [sum(x[0] == k for x in base) for k in KINDS[:3]]
                spans = sorted(base + extra, key=lambda s: (s[1], KINDS.index(s[0])))
                rows.append((*n, hashlib.sha256(told(base).encode()).hexdigest(), told(spans), len(extra)))
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *[pa.array(list(c), k) for c, k in zip(cols, kinds, strict=True)]], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_crf"])

    return docs.selectExpr("CAST(doc_id AS LONG) AS doc_id", "text").mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_crf long")


def op3_secret_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return scan(docs, fit(docs))
