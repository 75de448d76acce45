"""Language ID by a small byte convolutional network, trained and applied in numpy.

Bytes are embedded; filters of several widths slide over fixed-length windows; each
filter keeps its maximum; a softmax layer reads the maxima. For prediction the
first layer is compiled: what two neighbouring bytes add to every filter is
one row of a table, so a filter is a sum of table rows and no byte of a text is skipped.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stlake.llm.common import fold, hash_sample, map_batches, tidy

WINDOW = 256
WIDTHS = (2, 3, 4)
UNKNOWN = "und"
_LETTER = regex.compile(r"\p{L}")
#: Neighbouring windows share all but this many bytes less than a window, so every filter sees every place.
STRIDE = WINDOW - max(WIDTHS) + 1


def windows(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte windows (zero-padded), the text each belongs to, and its number of bytes that no window before it has.

    A window begins with the last bytes of the one before, so that filters also cross the borders.
    """
    shared = WINDOW - STRIDE
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    counts = np.array([max(-(-(len(r) - shared) // STRIDE), 1) if r else 0 for r in raw], dtype=np.int64)
    padded = [np.frombuffer(r.ljust(c * STRIDE + shared, b"\0"), dtype=np.uint8) for r, c in zip(raw, counts, strict=True) if c]
    parts = [np.lib.stride_tricks.sliding_window_view(p, WINDOW)[::STRIDE] for p in padded]
    data = np.concatenate(parts) if parts else np.empty((0, WINDOW), dtype=np.uint8)
    owner = np.repeat(np.arange(len(raw)), counts)
    size = np.full(len(owner), STRIDE)
    ends = np.cumsum(counts) - 1
    for k, r in enumerate(raw):
        if r:
            size[ends[k]] = len(r) - (counts[k] - 1) * STRIDE
    return data, owner, size


class Network:
    def __init__(self, langs: list[str], filters: int = 12, embed: int = 8, seed: int = 17):
        rng = np.random.default_rng(seed)
        self.langs, self.filters = langs, filters
        self.embed = (rng.standard_normal((256, embed)) * 0.5).astype(np.float32)
        self.embed[0] = 0
        self.kernel = [(rng.standard_normal((w * embed, filters)) / np.sqrt(w * embed)).astype(np.float32) for w in WIDTHS]
        self.bias = [np.zeros(filters, np.float32) for _ in WIDTHS]
        self.out = (rng.standard_normal((len(WIDTHS) * filters, len(langs))) * 0.1).astype(np.float32)
        self.out_bias = np.zeros(len(langs), np.float32)
        self._tables: tuple[np.ndarray, ...] | None = None

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_tables": None}

    def train(self, data: np.ndarray, y: np.ndarray, epochs: int = 4, batch: int = 64, rate: float = 4e-3, seed: int = 23) -> None:
        """Adam on the cross-entropy of single windows; classes weigh alike."""
        rng, e = np.random.default_rng(seed), self.embed.shape[1]
        weight = 1 / np.maximum(1, np.bincount(y, minlength=len(self.langs)))
        weight = (weight / (weight[y].mean() or 1)).astype(np.float32)
        params = [self.embed, *self.kernel, *self.bias, self.out, self.out_bias]
        first, second, t = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
        for _ in range(epochs):
            order = rng.permutation(len(y))
            for at in range(0, len(order), batch):
                rows = order[at : at + batch]
                x, n = data[rows], len(rows)
                emb = self.embed[x]
                cols, args, pooled = [], [], []
                for w, k, b in zip(WIDTHS, self.kernel, self.bias, strict=True):
                    c = np.concatenate([emb[:, j : WINDOW - w + 1 + j] for j in range(w)], axis=2)
                    z = c @ k + b
                    a = z.argmax(1)
                    cols.append(c)
                    args.append(a)
                    pooled.append(np.take_along_axis(z, a[:, None], 1)[:, 0])
                z = np.concatenate(pooled, 1)
                h = np.maximum(z, 0)
                s = h @ self.out + self.out_bias
                p = np.exp(s - s.max(1, keepdims=True))
                p /= p.sum(1, keepdims=True)
                p[np.arange(n), y[rows]] -= 1
                p *= (weight[y[rows]] / n)[:, None]
                grads_out, grads_b = h.T @ p, p.sum(0)
                dz = (p @ self.out.T) * (z > 0)
                d_embed, d_kernel, d_bias = np.zeros_like(self.embed), [], []
                for k, (w, c, a) in enumerate(zip(WIDTHS, cols, args, strict=True)):
                    d = dz[:, k * self.filters : (k + 1) * self.filters]
                    got = c[np.arange(n)[:, None], a]  # row, filter, w * e
                    d_kernel.append(np.einsum("nfk,nf->kf", got, d))
                    d_bias.append(d.sum(0))
                    back = d[:, :, None] * self.kernel[k].T[None]
                    for j in range(w):
                        np.add.at(d_embed, x[np.arange(n)[:, None], a + j].ravel(), back[:, :, j * e : (j + 1) * e].reshape(-1, e))
                d_embed[0] = 0
                t += 1
                for p_, g, m, v in zip(params, [d_embed, *d_kernel, *d_bias, grads_out, grads_b], first, second, strict=True):
                    m += 0.1 * (g - m)
                    v += 0.01 * (g * g - v)
                    p_ -= (rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)).astype(np.float32)
        self._tables = None

    def tables(self) -> tuple[np.ndarray, ...]:
        """Per byte pair: width 2 whole, width 3 first and last part, width 4 first and last half."""
        if self._tables is None:
            e, f = self.embed.shape[1], self.filters
            one = [[self.embed @ k[j * e : (j + 1) * e] for j in range(w)] for w, k in zip(WIDTHS, self.kernel, strict=True)]
            pair = lambda a, b: (a[:, None] + b[None]).reshape(65536, f)
            none = np.zeros((256, f), np.float32)
            head = np.concatenate([pair(one[0][0], one[0][1]), pair(one[1][0], one[1][1]), pair(one[2][0], one[2][1])], 1)
            tail = np.concatenate([pair(none, one[1][2]), pair(one[2][2], one[2][3])], 1)
            self._tables = np.ascontiguousarray(head), np.ascontiguousarray(tail)
        return self._tables

    def classify(self, data: np.ndarray, step: int = 128) -> np.ndarray:
        """Softmax of each window."""
        head, tail = self.tables()
        f, bias = self.filters, np.concatenate(self.bias)
        out = np.empty((len(data), len(self.langs)), np.float32)
        for at in range(0, len(data), step):
            x = data[at : at + step].astype(np.int32)
            n = len(x)
            codes = x[:, :-1] * 256 + x[:, 1:]
            h = head[codes]
            pooled = np.empty((n, 3 * f), np.float32)
            pooled[:, :f] = h[:, :, :f].max(1)
            t = tail[codes[:, 1:]]
            pooled[:, f : 2 * f] = (h[:, :-1, f : 2 * f] + t[:, :, :f]).max(1)
            pooled[:, 2 * f :] = (h[:, :-2, 2 * f :] + t[:, 1:, f:]).max(1)
            s = np.maximum(pooled + bias, 0) @ self.out + self.out_bias
            p = np.exp(s - s.max(1, keepdims=True))
            out[at : at + step] = p / p.sum(1, keepdims=True)
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """Language and its share of the windows' probability, windows weighted by their bytes."""
        usable = [k for k, t in enumerate(texts) if t and _LETTER.search(t)]
        names, scores = [UNKNOWN] * len(texts), [0.0] * len(texts)
        if not usable or not self.langs:
            return names, scores
        data, owner, size = windows([texts[k] for k in usable])
        p = self.classify(data) * size[:, None]
        total = np.zeros((len(usable), len(self.langs)))
        np.add.at(total, owner, p)
        total /= total.sum(1, keepdims=True)
        best = total.argmax(1)
        for k, row, b in zip(usable, total, best, strict=True):
            names[k], scores[k] = self.langs[b], float(min(1.0, row[b]))
        return names, scores


def drawn(text: Column, windows_per_text: int, seed: Column) -> Column:
    """Pieces of a text for training: one at a hashed place in each of equal parts of the whole text; all of a short text."""
    n, share = F.length(text), F.ceil(F.length(text) / windows_per_text)
    at = [k * share + F.pmod(F.xxhash64(seed, F.lit(k)), F.greatest(F.lit(1), share - WINDOW)) for k in range(windows_per_text)]
    pieces = F.array(*[F.substring(text, (p + 1).cast("int"), F.lit(WINDOW)) for p in at])
    return F.when(n <= WINDOW, F.array(text)).otherwise(F.filter(pieces, lambda p: p != ""))


def trained(docs: DataFrame, most_rows: int = 4000, windows_per_text: int = 3, modulus: int = 4, remainder: int = 2) -> Network:
    """Learns from at most ``most_rows`` different documents outside the held-out fold, chosen by a hash, and ``windows_per_text`` places of each, drawn from its whole text."""
    known = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull())
    usable = known.where(~fold(F.col("doc_id"), modulus, remainder)).withColumn("digest", F.xxhash64("text", "lang"))
    usable = usable.select("doc_id", "digest", drawn(F.col("text"), windows_per_text, F.col("digest")).alias("pieces"), "lang")
    rows = hash_sample(usable, most_rows, ("doc_id", "digest")).toPandas().sort_values(["doc_id", "digest"], ignore_index=True)
    return fitted(rows["pieces"].tolist(), rows["lang"].tolist())


def fitted(pieces: list[list[str]], langs: list[str]) -> Network:
    """A network trained on the first window of each piece; ``langs`` has a language per list of pieces."""
    net = Network(sorted(set(langs)))
    pairs = [(p, net.langs.index(lang)) for own, lang in zip(pieces, langs, strict=True) for p in own if _LETTER.search(p)]
    if pairs:
        data, owner, _ = windows([p for p, _ in pairs])
        data = data[np.searchsorted(owner, np.arange(len(pairs)))].copy()
        y = np.array([k for _, k in pairs])
        # short and cut windows too, so that short texts are known
        rng = np.random.default_rng(29)
        for k in np.flatnonzero(rng.random(len(y)) < 0.35):
            data[k, rng.integers(16, WINDOW) :] = 0
        net.train(data, y)
    return net


def predict(docs: DataFrame, modulus: int = 4, remainder: int = 2, most_rows: int = 4000) -> DataFrame:
    """Language of every whole text; one row per input row.

    Null texts and texts without a letter give ``und`` with score 0, as does everything
    when no labelled text exists. Repeated rows give a row each, an empty table none;
    columns besides ``doc_id``, ``text`` and (for training) ``lang`` are ignored.
    """
    net = trained(docs, most_rows=most_rows, modulus=modulus, remainder=remainder)

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        names, scores = net.predict(batch.column(1).to_pylist())
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    made = map_batches(docs.select(F.col("doc_id").cast("long"), "text"), one, "doc_id long, lang_pred string, score double", rows=128)
    return made.select("doc_id", fold(F.col("doc_id"), modulus, remainder).alias("held_out"), "lang_pred", "score")


def accepted(docs: DataFrame, least: float = 0.4) -> DataFrame:
    """Rows whose text has a language with at least ``least`` of the probability, as they came.

    Null texts and texts without a letter go; repeated rows stay repeated; an empty table gives none; where no labelled text exists, none is
    known and all go.
    """
    net = trained(docs)
    names = docs.columns

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                langs, scores = net.predict(part.column(part.schema.get_field_index("text")).to_pylist())
                yield part.filter(pa.array([n != UNKNOWN and s >= least for n, s in zip(langs, scores, strict=True)], pa.bool_()))
        tidy()

    return docs.mapInArrow(run, docs.schema).select(*[F.col(f"`{n}`") for n in names])
