"""Quality scores from pairwise preferences (Bradley-Terry) over text features.

A document of label 1 is preferred to one of label 0. Weights minimise the
logistic loss of the features' difference over such pairs, so a document's
strength is linear in its features. All labelled documents are learned from: they are
dealt into blocks, and in each block every one meets all of the other label. The strength at a given quantile of
all of them (the share of label 0 among them) becomes the threshold.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Callable, Iterator
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stlake.llm.common import fold, map_batches, stage, tidy

SYMBOLS = "#*$%&|<>@^~=_{}[]\\"
_PIPE = re.compile(r"[|#*$%&<>]")
FEATURES = (
    "symbols_per_char", "symbol_words", "worst_line_symbols", "adjacent_repeats", "worst_line_repeats", "distinct_words",
    "top_word", "duplicate_lines", "word_length", "short_words", "digits", "uppers", "log_words", "log_lines", "punctuated",
)


def features(text: str | None) -> list[float]:
    """Features of one whole text, all bounded or logarithmic; an empty text gives zeros."""
    text = text or ""
    words = text.split()
    n = len(words)
    if not n:
        return [0.0] * len(FEATURES)
    lines = [x for x in text.split("\n") if x.strip()]
    chars = sum(map(len, words))
    symbols = sum(map(text.count, SYMBOLS))
    repeats = sum(map(eq, words, words[1:]))
    worst_symbols = worst_repeats = 0.0
    marked = 0
    for line in lines:
        own = line.split()
        hit = len([w for w in own if _PIPE.search(w)]) if _PIPE.search(line) else 0
        marked += hit
        if len(own) > 1:
            worst_symbols = max(worst_symbols, hit / len(own))
            if repeats:
                worst_repeats = max(worst_repeats, sum(map(eq, own, own[1:])) / (len(own) - 1))
    counts = Counter(words)
    return [
        symbols / chars,
        marked / n,
        worst_symbols,
        repeats / n,
        worst_repeats,
        len(counts) / n,
        max(counts.values()) / n if n >= 10 else 0.0,
        1 - len(set(lines)) / len(lines),
        min(chars / n, 40.0) / 10,
        len([w for w in words if len(w) <= 3]) / n,
        sum(map(str.isdigit, text)) / chars if any(map(text.count, "0123456789")) else 0.0,
        len([w for w in words if w[0].isupper()]) / n,
        float(np.log1p(n)),
        float(np.log1p(len(lines))),
        min(1.0, (text.count(".") + text.count(",")) / n),
    ]


class Ranker:
    """Learned weights, threshold and scale; small enough to travel in a closure."""

    def __init__(self, mean: np.ndarray, spread: np.ndarray, weights: np.ndarray, threshold: float, scale: float, cut: float):
        self.mean, self.spread, self.weights = mean, spread, weights
        self.threshold, self.scale, self.cut = threshold, scale, cut

    def strength(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.spread) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        """In (0, 1); it equals ``cut`` at the threshold strength."""
        z = self.scale * (self.strength(x) - self.threshold) + np.log(self.cut / (1 - self.cut))
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


#: Sums a function of (features, labels, weights) over all blocks.
Total = Callable[[Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]], np.ndarray]
#: Rows of a block.
BLOCK = 1024


def _newton_sums(z: np.ndarray, y: np.ndarray, n: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Gradient, Hessian and number of a block's pairs, all of label 1 with all of label 0, without listing their differences."""
    g, b = z[y == 1], z[y == 0]
    both = n[y == 1][:, None] * n[y == 0][None, :]
    p = 1 / (1 + np.exp(np.clip((g @ w)[:, None] - (b @ w)[None, :], -40, 40)))  # chance of the wrong order
    q, h = both * p, both * p * (1 - p)
    cross = g.T @ h @ b
    hessian = (g * h.sum(1)[:, None]).T @ g + (b * h.sum(0)[:, None]).T @ b - cross - cross.T
    return np.concatenate([q.sum(0) @ b - q.sum(1) @ g, hessian.ravel(), [both.sum()]])


def fit(total: Total, cut: float = 0.3, l2: float = 1e-3, steps: int = 25) -> Ranker:
    """Newton's method on the pairwise logistic loss, by sums over blocks.

    With one label only, or no rows, all strengths are 0 and every score is 0.5.
    """
    d = len(FEATURES)
    sums = total(lambda x, y, n: np.concatenate([[n.sum(), n @ y], n @ x, n @ (x * x)]))
    rows, good = sums[:2]
    if not 0 < good < rows:
        return Ranker(np.zeros(d), np.ones(d), np.zeros(d), 0.0, 1.0, 0.5)
    mean = sums[2 : 2 + d] / rows
    spread = np.sqrt(np.maximum(sums[2 + d :] / rows - mean**2, 0))
    spread = np.where(spread > 1e-7, spread, 1.0)
    w = np.zeros(d)
    for _ in range(steps):
        found = total(lambda x, y, n: _newton_sums((x - mean) / spread, y, n, w))  # noqa: B023
        pairs = max(1.0, found[-1])
        move = np.linalg.solve(found[d:-1].reshape(d, d) / pairs + l2 * np.eye(d), found[:d] / pairs + l2 * w)
        w = w - move * min(1.0, 3.0 / (1e-12 + np.abs(move).max()))
        if np.abs(move).max() < 1e-6:
            break
    strength = Ranker(mean, spread, w, 0.0, 1.0, cut).strength
    # the least strength with the share of label 0 at or under it, narrowed down from the span of possible ones
    reach = total(lambda x, y, n: np.array([n @ strength(x) ** 2]))[0] ** 0.5 + 1e-9
    lo, hi, want = -reach, reach, rows - good
    below = 0.0
    for _ in range(5):
        edges = np.linspace(lo, hi, 1025)
        counts = total(lambda x, y, n: np.histogram(strength(x), edges, weights=n)[0])  # noqa: B023
        k = min(1023, int(np.searchsorted(below + np.cumsum(counts), want)))
        below += counts[:k].sum()
        lo, hi = edges[k], edges[k + 1]
        if not lo < hi or hi - lo < 1e-12:
            break
    threshold, a = float(hi), 1.0
    offset = np.log(cut / (1 - cut))

    def slope(x: np.ndarray, y: np.ndarray, n: np.ndarray) -> np.ndarray:
        t = strength(x) - threshold
        p = 1 / (1 + np.exp(-np.clip(a * t + offset, -40, 40)))
        return np.array([n @ ((p - y) * t), n @ (p * (1 - p) * t * t)])

    for _ in range(50):  # the scale alone is fitted to the labels; the threshold stays at the quantile
        g, h = total(slope) / rows
        old, a = a, float(np.clip(a - (g + 1e-3 * a) / (h + 1e-3), 0.05, 50.0))
        if abs(a - old) < 1e-6:
            break
    return Ranker(mean, spread, w, threshold, a, cut)


def learn(x: np.ndarray, y: np.ndarray, cut: float = 0.3) -> Ranker:
    """``fit`` on rows in memory."""
    parts = [(x[k : k + BLOCK], y[k : k + BLOCK], np.ones(len(y[k : k + BLOCK]))) for k in range(0, len(y), BLOCK)] or [(x, y, np.ones(0))]
    return fit(lambda f: sum(f(*p) for p in parts), cut)


def _matrix(column: pa.Array) -> np.ndarray:
    return np.asarray(column.flatten()).reshape(-1, len(FEATURES))


def _total(blocks: DataFrame) -> Total:
    """Sums by Spark: a row from each task that has blocks comes to the driver."""

    def total(f: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            found = None
            for batch in batches:
                for rows in batch.column(0):
                    r = rows.values
                    for at in range(0, len(r), BLOCK):
                        part = r.slice(at, BLOCK)
                        own = f(_matrix(part.field("x")), part.field("label").to_numpy(), part.field("w").to_numpy().astype(float))
                        found = own if found is None else found + own
            if found is not None:
                yield pa.RecordBatch.from_arrays([pa.array([found.astype(float)], pa.list_(pa.float64()))], ["v"])
            tidy()

        got = [np.array(r["v"]) for r in blocks.mapInArrow(run, "v array<double>").collect()]
        d = len(FEATURES)
        return sum(got) if got else f(np.zeros((0, d)), np.zeros(0, dtype=int), np.zeros(0))

    return total


def score(docs: DataFrame, labels: DataFrame, modulus: int = 5, remainder: int = 0, cut: float = 0.3) -> DataFrame:
    """Score every whole text; one row per input row.

    Features of every text are computed once and staged. Learns from all labelled documents outside the held-out
    fold; rows of one id and equal features are weighed by their number. Null and empty texts have all-zero features and are scored like any
    other; repeated rows give a row each; an empty table gives none; without usable
    labels every score is 0.5. Only ``doc_id`` and ``text`` are read.
    """

    def featured(batch: pa.RecordBatch) -> pa.RecordBatch:
        made = pa.array([features(t) for t in batch.column(1).to_pylist()], pa.list_(pa.float64()))
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1).is_valid(), made], ["doc_id", "has_text", "x"])

    docs = docs.select(F.col("doc_id").cast("long"), "text")
    docs = stage(map_batches(docs, featured, "doc_id long, has_text boolean, x array<double>", rows=512), "features")
    usable = F.col("doc_id").isNotNull() & F.col("quality").isNotNull() & ~fold(F.col("doc_id"), modulus, remainder)
    marked = labels.where(usable).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("quality").cast("int")).alias("label"))
    train = stage(docs.where("has_text").join(marked, "doc_id").groupBy("doc_id", "label", "x").agg(F.count(F.lit(1)).alias("w")), "labelled")
    block = F.pmod(F.xxhash64("doc_id", "x"), F.lit(max(1, -(-train.count() // BLOCK))))
    blocks = train.groupBy(block.alias("block")).agg(F.sort_array(F.collect_list(F.struct("doc_id", "label", "x", "w"))).alias("rows")).select("rows")
    ranker = fit(_total(stage(blocks, "blocks")), cut)

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        made = _matrix(batch.column(1))
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(ranker.score(made), pa.float64()), pa.array(ranker.strength(made), pa.float64())], ["doc_id", "score", "strength"])

    scored = map_batches(docs.select("doc_id", "x"), one, "doc_id long, score double, strength double", rows=8192)
    return scored.select("doc_id", fold(F.col("doc_id"), modulus, remainder).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"), "strength")
