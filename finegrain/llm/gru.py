"""The numpy side of the gated recurrent language model: network, training, scoring.

Symbols are numbers; class = number // width, place = number % width.  The softmax is
factored into the class and the place within the class; a class with one symbol in use needs
no place.  Nothing here knows Spark.
"""

from __future__ import annotations

import heapq

import numpy as np

HIDDEN, WIDTH = 16, 48
SYMBOLS = WIDTH * WIDTH
STREAMS, STEPS, RATE = 256, 16, 0.03
#: The count of a symbol number that stands for nothing.
UNUSED = -0.5
#: A training document runs in pieces of this many tokens at most, each from a zero state; scores know no pieces.
PIECE = 1024
#: Sequences scored in step with each other, and states whose output is computed at once.
TOGETHER, SCORE_STATES = 2048, 16_384

_SHAPES = {
    "embed": (SYMBOLS, HIDDEN), "w": (HIDDEN, 3 * HIDDEN), "b": (3 * HIDDEN,), "u": (HIDDEN, 3 * HIDDEN), "c": (3 * HIDDEN,),
    "class_w": (HIDDEN, WIDTH), "class_b": (WIDTH,), "place_w": (WIDTH, HIDDEN, WIDTH), "place_b": (WIDTH, WIDTH),
}


def initial(counts: np.ndarray, seed: int = 11) -> dict[str, np.ndarray]:
    """Random weights; the output biases are the unigram distribution of ``counts`` (one per symbol, UNUSED where there is none)."""
    rng = np.random.default_rng(seed)
    p = {k: (rng.normal(0, 0.1, s) if len(s) > 1 else np.zeros(s)).astype(np.float32) for k, s in _SHAPES.items()}
    n = np.zeros(SYMBOLS)
    n[: len(counts)] = counts + 0.5
    grid = n.reshape(WIDTH, WIDTH)
    with np.errstate(divide="ignore"):
        p["class_b"] = np.maximum(np.log(grid.sum(axis=1) / n.sum()), -1e4).astype(np.float32)
        p["place_b"] = np.maximum(np.log(grid) - np.log(np.maximum(grid.sum(axis=1, keepdims=True), 1e-9)), -1e4).astype(np.float32)
    p["place_w"] *= 0.1
    p["class_w"] *= 0.1
    return p


def pack(p: dict[str, np.ndarray]) -> bytes:
    return b"".join(np.ascontiguousarray(p[k], dtype=np.float32).tobytes() for k in _SHAPES)


def unpack(data: bytes) -> dict[str, np.ndarray]:
    flat, out, at = np.frombuffer(data, dtype=np.float32), {}, 0
    for k, s in _SHAPES.items():
        n = int(np.prod(s))
        out[k] = flat[at : at + n].reshape(s).copy()
        at += n
    return out


def cell(a: np.ndarray, h: np.ndarray, p: dict) -> tuple[np.ndarray, ...]:
    """One step: a is the input's share of the gates."""
    g = h @ p["u"]
    g += p["c"]
    zr = a[:, : 2 * HIDDEN] + g[:, : 2 * HIDDEN]
    zr *= 0.5
    np.tanh(zr, out=zr)
    zr *= 0.5
    zr += 0.5
    z, r, gn = zr[:, :HIDDEN], zr[:, HIDDEN:], g[:, 2 * HIDDEN :]
    n = r * gn
    n += a[:, 2 * HIDDEN :]
    np.tanh(n, out=n)
    new = h - n
    new *= z
    new += n
    return new, z, r, n, gn


def _softmax(x: np.ndarray) -> np.ndarray:
    """x becomes exp(x - its row's maximum); the row sums."""
    x -= x.max(axis=1, keepdims=True)
    np.exp(x, out=x)
    return x.sum(axis=1)


def _by_class(target: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(class, place, positions in order of class, where each class begins)."""
    cls, place = np.divmod(target.astype(np.int32), WIDTH)
    order = np.argsort(cls.astype(np.uint8) if WIDTH <= 256 else cls, kind="stable")
    return cls, place, order, np.concatenate([[0], np.cumsum(np.bincount(cls, minlength=WIDTH))])


def log_probs(h: np.ndarray, target: np.ndarray, p: dict) -> np.ndarray:
    """Natural log of P(target | h), class times place."""
    cls, place, order, cuts = _by_class(target)
    x = h @ p["class_w"]
    x += p["class_b"]
    total = _softmax(x)
    share = x[np.arange(len(h)), cls] / total
    sorted_place, part = place[order], np.ones(len(h), dtype=h.dtype)
    for c in np.flatnonzero((np.diff(cuts) > 0) & crowded(p)):
        a, b = cuts[c], cuts[c + 1]
        x = h[order[a:b]] @ p["place_w"][c]
        x += p["place_b"][c]
        total = _softmax(x)
        part[a:b] = x[np.arange(b - a), sorted_place[a:b]] / total
    tiny = np.finfo(h.dtype).tiny
    out = np.log(np.maximum(share, tiny))
    out[order] += np.log(np.maximum(part, tiny))
    return out


def crowded(p: dict) -> np.ndarray:
    """Classes of more than one symbol in use; the others' symbols have place probability 1."""
    return (p["place_b"] > -5e3).sum(axis=1) > 1


def _output_grads(h: np.ndarray, target: np.ndarray, p: dict, grads: dict) -> tuple[float, np.ndarray]:
    """Summed loss and its gradient by the states."""
    cls, place, order, cuts = _by_class(target)
    m, tiny = len(h), np.finfo(h.dtype).tiny
    d = h @ p["class_w"]
    d += p["class_b"]
    d /= _softmax(d)[:, None]
    rows = np.arange(m)
    loss = -float(np.log(np.maximum(d[rows, cls], tiny)).sum())
    d[rows, cls] -= 1
    grads["class_w"] = h.T @ d
    grads["class_b"] = d.sum(axis=0)
    dh = d @ p["class_w"].T
    sorted_place = place[order]
    for c in np.flatnonzero((np.diff(cuts) > 0) & crowded(p)):
        a, b = cuts[c], cuts[c + 1]
        x = h[order[a:b]]
        d = x @ p["place_w"][c]
        d += p["place_b"][c]
        d /= _softmax(d)[:, None]
        rows = np.arange(b - a)
        loss -= float(np.log(np.maximum(d[rows, sorted_place[a:b]], tiny)).sum())
        d[rows, sorted_place[a:b]] -= 1
        grads["place_w"][c] = x.T @ d
        grads["place_b"][c] = d.sum(axis=0)
        dh[order[a:b]] += d @ p["place_w"][c].T
    return loss, dh


def window(inp: np.ndarray, target: np.ndarray, h: np.ndarray, p: dict, end: int, live: np.ndarray | None = None) -> tuple[float, dict, np.ndarray]:
    """Loss and gradients of one window of (steps, streams), by back-propagation cut at its start.

    Places where ``live`` is false are after the end of their stream and count for nothing.
    """
    (steps, n), kind = inp.shape, p["u"].dtype
    share = (p["embed"] @ p["w"] + p["b"])[inp]
    on = (inp != end).astype(kind)[:, :, None]  # a new document starts from a zero state
    h0, z, r, new, gn, states = (np.empty((steps, n, HIDDEN), dtype=kind) for _ in range(6))
    for t in range(steps):
        np.multiply(h, on[t], out=h0[t])
        h, z[t], r[t], new[t], gn[t] = cell(share[t], h0[t], p)
        states[t] = h
    grads = {k: np.zeros_like(p[k]) for k in ("place_w", "place_b")}
    if live is None or live.all():
        loss, dout = _output_grads(states.reshape(-1, HIDDEN), target.ravel(), p, grads)
        dout = dout.reshape(steps, n, HIDDEN)
    else:
        loss, some = _output_grads(states[live], target[live], p, grads)
        dout = np.zeros_like(states)
        dout[live] = some
    # What the gates' inputs get of a state's gradient, for all steps at once.
    to_new = (1 - z) * (1 - new * new)
    to_z = (h0 - new) * z * (1 - z)
    to_r = gn * r * (1 - r)
    da, dg = np.empty((steps, n, 3 * HIDDEN), dtype=kind), np.empty((steps, n, 3 * HIDDEN), dtype=kind)
    dh, back = np.zeros((n, HIDDEN), dtype=kind), np.ascontiguousarray(p["u"].T)
    for t in range(steps - 1, -1, -1):
        dh += dout[t]
        dn = dh * to_new[t]
        da[t, :, :HIDDEN] = dh * to_z[t]
        da[t, :, HIDDEN : 2 * HIDDEN] = dn * to_r[t]
        da[t, :, 2 * HIDDEN :] = dn
        dg[t, :, : 2 * HIDDEN] = da[t, :, : 2 * HIDDEN]
        dg[t, :, 2 * HIDDEN :] = dn * r[t]
        dh *= z[t]
        dh += dg[t] @ back
        dh *= on[t]
    flat = dg.reshape(-1, 3 * HIDDEN)
    grads["u"], grads["c"] = h0.reshape(-1, HIDDEN).T @ flat, flat.sum(axis=0)
    # One row for each input symbol that occurs.
    order = np.argsort(inp.ravel(), kind="stable")
    seen = inp.ravel()[order]
    first = np.flatnonzero(np.concatenate([[True], seen[1:] != seen[:-1]]))
    rows = np.add.reduceat(da.reshape(-1, 3 * HIDDEN)[order], first, axis=0)
    grads["embed"] = np.zeros_like(p["embed"])
    grads["embed"][seen[first]] = rows @ p["w"].T
    grads["w"], grads["b"] = p["embed"][seen[first]].T @ rows, rows.sum(axis=0)
    return loss, grads, h


def lay_out(docs: list[np.ndarray], end: int, streams: int) -> list[np.ndarray]:
    """All documents, each with its end, dealt whole (in pieces of PIECE) to streams, the longest first to the shortest stream."""
    pieces = [w[a : a + PIECE] for d in docs for w in [np.append(d, end)] for a in range(0, len(w), PIECE)]
    total, longest = sum(map(len, pieces)), max(map(len, pieces), default=1)
    heap = [(0, k) for k in range(max(1, min(streams, total // longest)))]
    dealt: list[list[np.ndarray]] = [[] for _ in heap]
    for w in sorted(pieces, key=len, reverse=True):
        size, k = heapq.heappop(heap)
        dealt[k].append(w)
        heapq.heappush(heap, (size + len(w), k))
    # Longest first evens out the streams; learning wants another order inside them.
    rng = np.random.default_rng(len(pieces))
    out = [np.concatenate([x[i] for i in rng.permutation(len(x))]).astype(np.int64) for x in dealt if x]
    return sorted(out, key=len, reverse=True)


def train(docs: list[np.ndarray], p: dict, end: int, passes: int = 1, rate: float = RATE) -> tuple[dict, float]:
    """Truncated back-propagation over all tokens of all documents; (weights, mean loss)."""
    flows = lay_out(docs, end, STREAMS)
    p, m, v, t, total, seen = {k: x.copy() for k, x in p.items()}, {}, {}, 0, 0.0, 0
    size = np.array([len(f) for f in flows])
    for k in range(passes):
        h, before = np.zeros((len(flows), HIDDEN), dtype=p["u"].dtype), np.full(len(flows), end)
        for lo in range(0, int(size.max(initial=0)), STEPS):
            n, steps = int((size > lo).sum()), min(STEPS, int(size[0]) - lo)
            out = np.full((steps, n), end, dtype=np.int64)
            for i, f in enumerate(flows[:n]):
                part = f[lo : lo + steps]
                out[: len(part), i] = part
            inp = np.concatenate([before[None, :n], out[:-1]])
            live = (lo + np.arange(steps))[:, None] < size[None, :n]
            loss, grads, h = window(inp, out, h[:n], p, end, live)
            before, count, t = out[-1], int(live.sum()), t + 1
            if k == passes - 1:
                total, seen = total + loss, seen + count
            fall = rate / (1 + t / 400)
            for name, g in grads.items():
                g *= np.float32(8 / count)
                if name not in m:
                    m[name], v[name] = np.zeros_like(g), np.zeros_like(g)
                m[name] += np.float32(0.1) * (g - m[name])
                g *= g
                v[name] += np.float32(0.01) * (g - v[name])
                bend = np.sqrt(v[name] / np.float32(1 - 0.99**t))
                bend += np.float32(1e-4)
                p[name] -= np.float32(fall / (1 - 0.9**t)) * m[name] / bend
    return p, total / max(seen, 1)


def score(docs: list[np.ndarray], p: dict, end: int) -> np.ndarray:
    """Natural log-likelihood of each whole document with its end; the state crosses windows.

    Documents of similar length run in step; memory follows the tokens, not rows times the longest.
    """
    out = np.zeros(len(docs))
    table = p["embed"] @ p["w"] + p["b"]
    by_size, close = sorted(range(len(docs)), key=lambda i: -len(docs[i])), np.array([end])
    for lo in range(0, len(docs), TOGETHER):
        group = np.array(by_size[lo : lo + TOGETHER])
        size = np.array([len(docs[i]) + 1 for i in group])
        flow = np.concatenate([x for i in group for x in (docs[i], close)], dtype=np.int16, casting="unsafe")
        start = np.cumsum(size) - size
        n, at = len(group), 0
        h, before = np.zeros((n, HIDDEN), dtype=p["u"].dtype), np.full(n, end, dtype=np.int16)
        states, targets, whose, held = [], [], [], 0
        while n:
            h = cell(table[before], h, p)[0]
            before = flow[start[:n] + at]
            states.append(h)
            targets.append(before)
            whose.append(n)
            held, at = held + n, at + 1
            left = int(np.searchsorted(-size[:n], -at, side="left"))  # documents longer than ``at``
            if held >= SCORE_STATES or not left:
                lp = log_probs(np.concatenate(states), np.concatenate(targets), p)
                who = np.concatenate([np.arange(w) for w in whose])
                out[group[: whose[0]]] += np.bincount(who, weights=lp, minlength=whose[0])
                states, targets, whose, held = [], [], [], 0
            if left < n:
                n, h, before = left, h[:left], before[:left]
    return out
