"""Mixing sources to target weights by entropy balancing (operator 4).

Document rates minimise the relative entropy to the uniform rate under token constraints:
every source's tokens meet its target, the tokens of every length band stay near the band's
share of the corpus, no rate is above the most copies.  A document is in one constraint of
each kind, so the convex dual couples all multipliers and its optimum gives the rate
min(most, exp(size * (source's multiplier + band's multiplier))).

Newton iterations solve the dual.  Each is one distributed aggregate over the counts of
(source, size): gradient, Hessian and objective per (source, band), for several step lengths
at once; the driver solves a system of one unknown a band, since the sources' block is
diagonal, and takes the best step length.  Sources that are to be taken whole and most times
are fixed beforehand.  Bands give way (SLACK), sources do not: at the end each source's own
multiplier is solved once more with the bands' held.

Rates are then rounded to whole copies: going from large to small sizes
within a source, each size takes the number of copies that brings the running total
nearest to the running target, and single copies or pairs of copies move while that brings
the source's total nearer.  The copies of one size are dealt by a hash order of the ids.

Defined cases: null or empty texts have size 0 and are taken 0 times; a null source is a
source of its own, last in order; repeated rows are separate documents and share copies;
rows without an id are dealt by their place in the written sizes;
an empty table gives an empty result; extra columns are dropped on entry.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from finegrain.llm.common import SPACE_WORD, small_side, stash, table

#: Weights by order of the sources, repeating; the most copies of a document; Newton steps and tolerance.
WEIGHTS, MOST, STEPS, TOLERANCE = (1, 2, 3), 3, 60, 1e-12
#: Length bands by powers of this number of words; how far a band's tokens may miss their share, relative, by unit of its tilt.
BAND, BANDS, SLACK = 4, 8, 0.05
#: Newton steps of the coupled dual, its tolerance, and the step lengths tried in each.
JOINT_STEPS, JOINT_TOLERANCE, LENGTHS = 25, 1e-6, (1.0, 0.5, 0.2, 0.05)
#: Sources up to this number are broadcast.
MAX_SOURCES = 100_000
#: Parts into which the rank order within one (source, size) is cut, so copies of one text never meet in one task.
PARTS = 64


def sizes(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.col("source"), F.regexp_count(F.coalesce("text", F.lit("")), F.lit(SPACE_WORD)).cast("long").alias("size"))


def targets(totals: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """(source, source_size, target) from (source, source_size): water filling with ceilings.

    Sources reach their ceiling in the order of ceiling / weight; the level after the last
    one that does is what is left over the weights that are left.  One row a source, so the
    windows see a catalogue, not the corpus.
    """
    one = Window.orderBy(F.col("source").asc_nulls_last())
    w = totals.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(one) - 1) % len(weights) + 1).cast("int")).cast("long"))
    rise = Window.orderBy((F.col("source_size") / F.col("weight")), F.col("source").asc_nulls_last())
    whole = Window.partitionBy(F.lit(1))
    before = rise.rowsBetween(Window.unboundedPreceding, -1)
    w = w.withColumns({
        "all": F.sum("source_size").over(whole), "all_w": F.sum("weight").over(whole),
        "gone": F.coalesce(F.sum("source_size").over(before), F.lit(0)) * most, "gone_w": F.coalesce(F.sum("weight").over(before), F.lit(0)),
    })
    left, left_w = F.col("all") - F.col("gone"), F.col("all_w") - F.col("gone_w")
    w = w.withColumn("full", most * F.col("source_size") * left_w <= left * F.col("weight"))
    # Fullness is monotone along ``rise``: the level is set by the first source that is not full.
    level = F.min(F.when(~F.col("full"), F.struct(F.col("gone").alias("gone"), F.col("gone_w").alias("gone_w")))).over(whole)
    share = F.col("weight") * (F.col("all") - level["gone"]) / (F.col("all_w") - level["gone_w"])
    return w.select("source", "source_size", F.when(F.col("full"), (most * F.col("source_size")).cast("double")).otherwise(share.cast("double")).alias("target"))


def dual_rates(sizes_by_group: np.ndarray, want: np.ndarray, steps: int = STEPS) -> np.ndarray:
    """Newton on the dual  sum_g (S_g e^l_g - l_g T_g): the rates e^l of all constraints at once.

    Steps are damped to one unit, which keeps the exponential from overshooting.
    """
    live = (sizes_by_group > 0) & (want > 0)
    dual = np.zeros(len(want))
    s, t = sizes_by_group[live].astype(float), want[live].astype(float)
    for _ in range(steps):
        mass = s * np.exp(dual[live])
        step = np.clip((t - mass) / mass, -1, 1)
        dual[live] += step
        if step.size == 0 or np.max(np.abs(step)) < TOLERANCE:
            break
    return np.where(live, np.exp(dual), 0.0)


def document_rates(size: np.ndarray, n: np.ndarray, want: float, most: int = MOST, tilt: np.ndarray | float = 0.0) -> np.ndarray:
    """Rates min(most, e^(l size + tilt)) of the n documents of each size, l by Newton on the source's dual.

    Steps that leave the bracket of the root, which the bound on rates can cause, halve it.
    """
    s, k = size.astype(float), n.astype(float)
    whole, cap = float(s @ k), float(np.log(most))
    if want <= 0 or whole <= 0:
        return np.zeros(len(s))
    if want >= most * whole * (1 - TOLERANCE):
        return np.full(len(s), float(most))
    tilt = np.broadcast_to(np.asarray(tilt, dtype=float), s.shape)
    some = s > 0
    low, high, dual = float(((np.log(want / whole) - tilt[some]) / s[some]).min()), float(((cap - tilt[some]) / s[some]).max()), 0.0
    low, dual = min(low, 0.0), min(max(0.0, low), high)
    rates = lambda m: np.exp(np.minimum(m * s + tilt, cap))
    for _ in range(4 * STEPS):
        r = rates(dual)
        miss = want - float((k * s) @ r)
        if abs(miss) <= TOLERANCE * want:
            break
        low, high = (dual, high) if miss > 0 else (low, dual)
        bend = float((k * s * s) @ np.where(dual * s + tilt < cap, r, 0.0))
        step = dual + miss / bend if bend > 0 else high
        dual = step if low < step < high else (low + high) / 2
    return rates(dual)


def band_of(size: Column) -> Column:
    """Number of the length band: powers of BAND words, the last one open."""
    return sum(((size >= BAND**k).cast("int") for k in range(2, BANDS + 1)), F.lit(0))


def band_numbers(size: np.ndarray) -> np.ndarray:
    return sum((size >= BAND**k).astype(int) for k in range(2, BANDS + 1))


def newton_direction(g_source: np.ndarray, g_band: np.ndarray, cross: np.ndarray, ridge: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The Newton step of the coupled dual; ``cross`` holds the Hessian's (source, band) entries, whose sums are its diagonals.

    The sources' block is diagonal: it is eliminated, a system of one unknown a band is left.
    """
    own = cross.sum(axis=1)
    own = own + 1e-9 * max(float(own.max(initial=0.0)), 1e-300)
    left = np.diag(cross.sum(axis=0) + ridge) - cross.T @ (cross / own[:, None])
    step = np.linalg.lstsq(left, -(g_band - cross.T @ (g_source / own)), rcond=1e-12)[0]
    return -(g_source + cross @ step) / own, step


def balance(cells: DataFrame, goal: list, most: int = MOST, slack: float = SLACK) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """(multiplier of each source, multiplier of each band, objective by step) of the coupled dual.

    ``cells`` is (sid, size, band, n, dual): the counts with the sources' multipliers to start
    from.  ``goal`` are rows (sid, source_size, target) in order of sid from 0.
    """
    want = np.array([r["target"] for r in goal])
    have = np.array([r["source_size"] for r in goal], dtype=float)
    free = (want > 0) & (want < most * have * (1 - TOLERANCE))
    cap, n_sources = float(np.log(most)), len(goal)
    alpha, beta = np.zeros(n_sources), np.zeros(BANDS)
    start = cells.groupBy("sid").agg(F.first("dual").alias("dual")).collect()  # one row a source
    for r in start:
        alpha[r["sid"]] = r["dual"]
    shares = {r["band"]: (float(r["t"]), float(r["q"])) for r in cells.groupBy("band").agg(F.sum(F.col("n") * F.col("size")).alias("t"), F.sum(F.col("n") * F.col("size") * F.col("size")).alias("q")).collect()}
    tokens = np.array([shares.get(b, (0.0, 0.0))[0] for b in range(BANDS)])
    bent = np.array([shares.get(b, (0.0, 0.0))[1] for b in range(BANDS)])
    goal_band = tokens * (want.sum() / max(tokens.sum(), 1.0))
    ridge = np.maximum(slack * bent, 1e-9)
    spark, size, n = cells.sparkSession, F.col("size"), F.col("n")

    def measure(d_alpha: np.ndarray, d_beta: np.ndarray, lengths: tuple[float, ...]) -> list[tuple]:
        """Of each step length: objective, gradients and Hessian entries, from one aggregate."""
        rows = [(i, float(alpha[i]), float(d_alpha[i]), bool(free[i])) for i in range(n_sources)]
        m = spark.createDataFrame(rows, "s int, a double, da double, free boolean")
        d = cells.join(small_side(m, n_sources, MAX_SOURCES), cells["sid"] == m["s"])
        pick = lambda v: F.element_at(F.array(*[F.lit(float(x)) for x in v]), F.col("band") + 1)
        sums = []
        for j, t in enumerate(lengths):
            u = F.when(F.col("free"), size * (F.col("a") + t * F.col("da") + pick(beta) + t * pick(d_beta))).otherwise(cap)
            rate = F.when(size > 0, F.exp(F.least(u, F.lit(cap)))).otherwise(0.0)
            value = F.when(F.col("free"), F.when(u < cap, rate).otherwise(most * (1 + u - cap)))
            sums += [F.sum(n * size * rate).alias(f"t{j}"), F.sum(F.when(F.col("free") & (u < cap), n * size * size * rate)).alias(f"h{j}"), F.sum(F.when(size > 0, n * value)).alias(f"v{j}")]
        got = d.groupBy("sid", "band").agg(*sums).collect()  # one row for each source and band
        out = []
        for j, t in enumerate(lengths):
            tok, hess, value = np.zeros((n_sources, BANDS)), np.zeros((n_sources, BANDS)), 0.0
            for r in got:
                tok[r["sid"], r["band"]], hess[r["sid"], r["band"]] = r[f"t{j}"], r[f"h{j}"] or 0.0
                value += r[f"v{j}"] or 0.0
            a, b = alpha + t * d_alpha, beta + t * d_beta
            fixed = tok[~free].sum(axis=0)
            value += 0.5 * float(ridge @ (b * b)) - float(want[free] @ a[free]) - float((goal_band - fixed) @ b)
            out.append((value, np.where(free, tok.sum(axis=1) - want, 0.0), tok.sum(axis=0) - goal_band + ridge * b, hess, t))
        return out

    now = measure(np.zeros(n_sources), np.zeros(BANDS), (1.0,))[0]
    path = [now[0]]
    for _ in range(JOINT_STEPS):
        if not free.any() or max(np.abs(now[1]).max() / max(want.max(), 1.0), np.abs(now[2]).max() / max(goal_band.max(), 1.0)) < JOINT_TOLERANCE:
            break
        d_alpha, d_beta = newton_direction(now[1], now[2], now[3], ridge)
        d_alpha = np.where(free, d_alpha, 0.0)
        best = min(measure(d_alpha, d_beta, LENGTHS), key=lambda x: x[0])
        if not best[0] < now[0]:
            break
        alpha, beta, now = alpha + best[4] * d_alpha, beta + best[4] * d_beta, best
        path.append(now[0])
    return alpha, beta, path


def diffuse(size: np.ndarray, n: np.ndarray, rate: float | np.ndarray, most: int = MOST) -> np.ndarray:
    """Copies of each distinct size, largest first, so the running total follows the running target."""
    out, due = np.zeros(len(size), dtype=np.int64), 0.0
    rate = np.broadcast_to(rate, size.shape)
    for k in np.argsort(-size, kind="stable"):
        if size[k] > 0:
            due += float(rate[k]) * float(size[k]) * float(n[k])
            out[k] = min(max(int(due / size[k] + 0.5), 0), most * int(n[k]))
            due -= float(out[k]) * float(size[k])
    return repair(size, n, out, due, most)


def repair(size: np.ndarray, n: np.ndarray, copies: np.ndarray, due: float, most: int = MOST) -> np.ndarray:
    """Move single copies, then pairs of them, while that brings the total nearer to the target.

    Sources of few documents need it: their last sizes can be too small, or used up, to
    take what is left.  Sizes next to each other in order stand for all partners in a pair.
    """
    out = copies.copy()
    for _ in range(64):
        up, down = size[(out < most * n) & (size > 0)], size[(out > 0) & (size > 0)]
        single = np.concatenate([up, -down]).astype(float)
        give, best = None, abs(due) - 0.5
        if len(single) and np.min(np.abs(due - single)) < best:
            give = (float(single[np.argmin(np.abs(due - single))]),)
            best = abs(due - give[0])
        if len(up) and len(down):
            order = np.sort(down)
            at = np.clip(np.searchsorted(order, up - due), 1, len(order)) - 1
            for k in (at, np.minimum(at + 1, len(order) - 1)):
                rest = np.abs(due - (up - order[k]))
                i = int(np.argmin(rest))
                if rest[i] < best and up[i] != order[k][i]:
                    give, best = (float(up[i]), -float(order[k][i])), rest[i]
        if give is None:
            return out
        for g in give:
            out[np.flatnonzero((size == abs(g)) & ((out < most * n) if g > 0 else (out > 0)))[0]] += 1 if g > 0 else -1
            due -= g
    return out


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, slack: float = SLACK) -> DataFrame:
    """doc_id, size, source, source_size, target, rate, copies, taken: one row per document row."""
    d = sizes(docs)
    part = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("#"), F.monotonically_increasing_id().cast("string"))), F.lit("mix")), F.lit(PARTS))
    d = stash(d.withColumn("part", part), "mix-sizes")
    by_size = d.groupBy("source", "size").agg(F.count("*").alias("n"))
    goal = targets(by_size.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size")), weights, most)
    goal = stash(goal.withColumn("sid", (F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1).cast("int")), "mix-goal")

    def begin(group: pd.DataFrame) -> pd.DataFrame:
        """A source's multiplier if it were alone."""
        group = group.sort_values("size")
        s, n = group["size"].to_numpy(), group["n"].to_numpy()
        rate = document_rates(s, n, float(group["target"].iloc[0]), most)
        inner = (s > 0) & (rate > 0) & (rate < most)
        dual = float(np.median(np.log(rate[inner]) / s[inner])) if inner.any() else 0.0
        return group.assign(dual=dual)[["sid", "source", "size", "n", "source_size", "target", "dual"]]

    g = goal.select(F.col("source").alias("g"), "source_size", "target", "sid")
    cells = by_size.join(g, F.col("source").eqNullSafe(F.col("g"))).drop("g")
    cells = cells.groupBy("sid").applyInPandas(begin, "sid int, source string, size long, n long, source_size long, target double, dual double")
    cells = stash(cells.withColumn("band", band_of(F.col("size"))), "mix-cells")
    rows = goal.orderBy("sid").collect()  # one row a source
    _, beta, _ = balance(cells.select("sid", "size", "band", "n", "dual"), rows, most, slack) if rows else (None, np.zeros(BANDS), None)

    def plan(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("size")
        s, n = group["size"].to_numpy(), group["n"].to_numpy()
        rate = document_rates(s, n, float(group["target"].iloc[0]), most, s * beta[band_numbers(s)])
        return group.assign(rate=rate, copies=diffuse(s, n, rate, most))[["source", "size", "n", "source_size", "target", "rate", "copies"]]

    planned = cells.groupBy("sid").applyInPandas(plan, "source string, size long, n long, source_size long, target double, rate double, copies long")
    # Each document's place among those of its size: the offset of its part, then its rank in the part.
    parts = d.groupBy("source", "size", "part").agg(F.count("*").alias("m"))
    ahead = Window.partitionBy("source", "size").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.withColumn("ahead", F.coalesce(F.sum("m").over(ahead), F.lit(0)))
    p = planned.select(F.col("source").alias("p_source"), F.col("size").alias("p_size"), "n", "source_size", "target", "rate", "copies")
    parts = parts.join(p, F.col("source").eqNullSafe(F.col("p_source")) & (F.col("size") == F.col("p_size"))).select(
        F.col("source").alias("q_source"), F.col("size").alias("q_size"), F.col("part").alias("q_part"), "ahead", "n", "source_size", "target", "rate", F.col("copies").alias("total"))
    inside = Window.partitionBy("source", "size", "part").orderBy(F.xxhash64("doc_id"), "doc_id")
    ranked = d.withColumn("rank", F.row_number().over(inside))
    out = ranked.join(parts, F.col("source").eqNullSafe(F.col("q_source")) & (F.col("size") == F.col("q_size")) & (F.col("part") == F.col("q_part")))
    extra = F.when(F.col("ahead") + F.col("rank") <= F.col("total") % F.col("n"), 1).otherwise(0)
    copies = F.floor(F.col("total") / F.col("n")) + extra
    return out.select("doc_id", "size", "source", "source_size", "target", "rate", copies.cast("long").alias("copies"), (copies * F.col("size")).cast("long").alias("taken"))


def expand(mixed: DataFrame) -> DataFrame:
    """One row for each copy that the mix takes."""
    return mixed.where("copies > 0").select("*", F.explode(F.expr("sequence(1, copies)")).alias("copy"))


def op4_entropy_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents", "doc_id", "text", "source")).select("doc_id", "size", "source_size", "target", "taken", "copies")
