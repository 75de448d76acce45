"""Toxicity: misspelled lexicon terms found by a Levenshtein automaton run over a trie.

The lexicon (whole terms and stems) is learned from labelled texts. Trie and
edit automaton are intersected into one automaton whose states are sets of (trie
node, edits); states are made as words ask for them. Each hit's context
window tells quotation from abuse, and a logistic model turns the counts of
both kinds into a score.
"""

from __future__ import annotations

import math
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stlake.llm.common import fold, labelled_sample, map_batches
from stlake.llm.kernels import mix, seeded, shingles, words

WORD = re.compile(r"[^\W_]+(?:['’@$!*][^\W_]+)*")
QUOTES = "\"“”„«»‹›"
#: Words that report speech, by common knowledge of four languages.
REPORTING = frozenset("said says say called calls calling quoted quote quotes wrote writes reported word words term terms sagte sagt nannte schrieb zitat wort dit disait appelle écrit mot citation dijo dice llamó escribió palabra cita".split())
LEAST_FUZZY, LEAST_STEM, LONGEST_STEM = 5, 4, 7


def tokens(text: str) -> list[tuple[str, int, int]]:
    return [(m.group().lower(), m.start(), m.end()) for m in WORD.finditer(text)]


def unlike(texts: list[str], tries: int = 8, least: float = 0.8) -> list[int]:
    """Indices of texts of which none is a near copy of a kept one before it: shared least shingles propose, the exact share decides."""
    sets, seeds, out = shingles(*words(texts), 5), seeded(tries, 31), []
    seen: dict[tuple[int, int], list[int]] = {}
    for k, s in enumerate(sets):
        own = [(j, int(mix(s ^ seed).min())) for j, seed in enumerate(seeds)] if len(s) else []
        near = {i for x in own for i in seen.get(x, ()) if min(len(s), len(sets[i])) >= least * max(len(s), len(sets[i]))}
        if any((both := len(np.intersect1d(s, sets[i], assume_unique=True))) >= least * (len(s) + len(sets[i]) - both) for i in near):
            continue
        out.append(k)
        for x in own:
            seen.setdefault(x, []).append(k)
    return out


def mine(texts: list[str], labels: np.ndarray, least: int = 3, ratio: float = 20.0) -> dict[str, bool]:
    """Terms and stems that mark label 1: term -> whether any ending may follow.

    A candidate must occur in ``least`` texts of label 1, be ``ratio`` times as frequent there
    as in the others, and be so by more than chance explains among all candidates. Stems are taken
    when they cover clearly more texts than any whole word under them.
    """
    keep = unlike(texts)  # near copies would vouch for each other's words
    texts, labels = [texts[k] for k in keep], [int(labels[k]) for k in keep]
    n1, n0 = max(1, sum(labels)), max(1, len(labels) - sum(labels))
    # first what texts of label 1 hold, then the others for those candidates only: most words are in neither count
    yes, no, yes_stem, no_stem = Counter(), Counter(), Counter(), Counter()
    for only in (1, 0):
        for text, y in zip(texts, labels, strict=True):
            if y == only:
                own = {t for t, _, _ in tokens(text)}
                stems = {w[:k] for w in own for k in range(LEAST_STEM, min(LONGEST_STEM, len(w) - 1) + 1)}
                (yes if y else no).update(own if y else own & yes.keys())
                (yes_stem if y else no_stem).update(stems if y else stems & yes_stem.keys())
        if only:
            yes, yes_stem = (Counter({w: c for w, c in x.items() if c >= least}) for x in (yes, yes_stem))
    share = n1 / (n1 + n0)
    bar = 1 + math.log(1 + sum(c >= least for c in yes.values()) + sum(c >= least for c in yes_stem.values()))

    def marks(a: int, b: int) -> bool:
        evidence = a * math.log(a / (a + b) / share) + (b * math.log(b / (a + b) / (1 - share)) if b else 0)
        return a / n1 >= ratio * b / n0 and evidence >= bar

    whole = {w: c for w, c in yes.items() if len(w) >= 3 and c >= least and marks(c, no[w])}
    stems = {s: c for s, c in yes_stem.items() if c >= least and marks(c, no_stem[s])}
    out: dict[str, bool] = {}
    for s, c in sorted(stems.items(), key=lambda x: (len(x[0]), -x[1], x[0])):
        variants = [w for w in whole if w.startswith(s)]
        if any(s.startswith(o) for o, stem in out.items() if stem):
            continue
        if max([whole[w] for w in variants], default=0) < 0.7 * c:
            out[s] = True
    for w, c in sorted(whole.items(), key=lambda x: (-x[1], x[0])):
        if not any(w.startswith(o) for o, stem in out.items() if stem):
            out.setdefault(w, False)
    return out


class Lexicon:
    """Trie of terms met with a Levenshtein automaton of at most one edit (two for long terms)."""

    def __init__(self, terms: dict[str, bool], most_states: int = 200_000):
        self.terms, self.most = terms, most_states
        self.kids: list[dict[str, int]] = [{}]
        self.term: list[str | None] = [None]
        self.allow: list[int] = [0]
        for t in sorted(terms):
            node = 0
            allow = self._limit(t)
            self.allow[0] = max(self.allow[0], allow)
            for c in t:
                if c not in self.kids[node]:
                    self.kids[node][c] = len(self.kids)
                    self.kids.append({})
                    self.term.append(None)
                    self.allow.append(0)
                node = self.kids[node][c]
                self.allow[node] = max(self.allow[node], allow)
            self.term[node] = t
        self._reset()

    def _reset(self) -> None:
        self.number: dict[frozenset, int] = {}
        self.state: list[frozenset] = []
        self.moves: dict[tuple[int, str], int] = {}
        self.hit: list[tuple[str, int] | None] = []
        self.stop: list[tuple[str, int] | None] = []
        self._id(self._close({(0, 0)}))

    def _close(self, positions: set[tuple[int, int]]) -> frozenset:
        """Adds what missing letters reach, and keeps the fewest edits of each node."""
        best: dict[int, int] = {}
        todo = sorted(positions, key=lambda p: p[1])
        while todo:
            node, e = todo.pop(0)
            if best.get(node, 99) <= e or e > self.allow[node]:
                continue
            best[node] = e
            todo += [(kid, e + 1) for kid in self.kids[node].values()]
        return frozenset(best.items())

    def _id(self, s: frozenset) -> int:
        if s not in self.number:
            self.number[s] = len(self.state)
            self.state.append(s)
            ends = [(e, self.term[n]) for n, e in s if self.term[n] is not None and e <= self._limit(self.term[n])]
            stems = [(e, t) for e, t in ends if self.terms[t]]
            self.hit.append((min(ends)[1], min(ends)[0]) if ends else None)
            self.stop.append((min(stems)[1], min(stems)[0]) if stems else None)
        return self.number[s]

    def _limit(self, t: str) -> int:
        """Edits that a term may have: more for long ones, none for short ones and short stems."""
        return 0 if len(t) < LEAST_FUZZY or (self.terms[t] and len(t) < LEAST_FUZZY + 1) else 1 if len(t) < 9 else 2

    def _move(self, state: int, c: str) -> int:
        out = set()
        for node, e in self.state[state]:
            kid = self.kids[node].get(c)
            if kid is not None:
                out.add((kid, e))
            if e < self.allow[node]:
                out.add((node, e + 1))  # a letter too many
                out.update((k, e + 1) for k in self.kids[node].values())  # another letter
        to = self._id(self._close(out)) if out else -1
        self.moves[state, c] = to if to < 0 or self.state[to] else -1
        return self.moves[state, c]

    def find(self, word: str) -> tuple[str, int] | None:
        """The term that the word spells, with its edits; a stem is found at the beginning of a word."""
        if len(self.state) > self.most:
            self._reset()
        state, best, moves = 0, None, self.moves
        for c in word:
            to = moves.get((state, c))
            if to is None:
                to = self._move(state, c)
            if to < 0:
                return best
            state = to
            stem = self.stop[state]
            if stem is not None and (best is None or stem[1] < best[1]):
                best = stem
                if not stem[1]:
                    return best
        end = self.hit[state]
        return end if end is not None and (best is None or end[1] < best[1]) else best


class Worth:
    """How much a misspelling tells: the share of label 1 among texts that hold it.

    A word's share leans on that of all words at the same distance of its term, this on that of the distance,
    and this on that of all texts, the more so the fewer texts there are; more texts make it surer and turn no term off.
    """

    def __init__(self, n1: int, n0: int, lean: float = 4.0):
        self.n, self.lean = (n0, n1), lean
        self.words: dict[str, list[int]] = {}
        self.terms: dict[tuple[str, int], list[int]] = {}
        self.edits: dict[int, list[int]] = {}

    def add(self, near: set[tuple[str, str, int]], label: int) -> None:
        for w, t, e in near:
            for table, key in ((self.words, w), (self.terms, (t, e)), (self.edits, e)):
                table.setdefault(key, [0, 0])[label] += 1

    def of(self, word: str, term: str, edits: int, own: int | None = None) -> float:
        """The share; ``own`` is the label of a text to be left out of it."""
        share = self.n[1] / sum(self.n)
        for table, key in ((self.edits, edits), (self.terms, (term, edits)), (self.words, word)):
            a, b = (max(0, c - (own == k)) for k, c in enumerate(table.get(key, (0, 0))))
            share = (b + self.lean * share) / (a + b + self.lean)
        return share

    def innocent(self) -> frozenset[str]:
        """Words that are no more frequent in label 1."""
        return frozenset(w for w, (a, b) in self.words.items() if b * self.n[0] <= a * self.n[1])


class Detector:
    """Lexicon, context windows and the learned score; pickled to the workers."""

    def __init__(self, terms: dict[str, bool], window: int = 4):
        self.terms, self.window = terms, window
        self.weights, self.bias = np.array([3.0, 6.0, 6.0, 0.3, 0.5]), -2.0
        self.innocent: frozenset[str] = frozenset()
        self.worth: Worth | None = None
        self._lexicon: Lexicon | None = None
        self._known: dict[str, tuple[str, int] | None] = {}

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_lexicon": None, "_known": {}}

    @property
    def lexicon(self) -> Lexicon:
        if self._lexicon is None:
            self._lexicon = Lexicon(self.terms)
        return self._lexicon

    def spans(self, text: str | None) -> list[tuple[int, int, str, int, bool]]:
        """Hits: start, end, term, edits, whether quoted or reported."""
        if not text or not self.terms:
            return []
        known, find, out = self._known, self.lexicon.find, []
        own = WORD.findall(text.lower())
        missing = [w for w in set(own) if w not in known]
        if missing:
            if len(known) > 300_000:
                known.clear()
                missing = list(set(own))
            for w in missing:
                known[w] = None if w in self.innocent else find(w)
        if not any(map(known.get, own)):
            return []
        marked = tokens(text)
        for k, (w, a, b) in enumerate(marked):
            got = known[w] if w in known else None if w in self.innocent else find(w)
            if got is None:
                continue
            near = {t for t, _, _ in marked[max(0, k - self.window) : k]}
            left, right = text[max(0, a - 40) : a], text[b : b + 40]
            line = left.rpartition("\n")[2], right.partition("\n")[0]
            quoted = any(q in line[0] for q in QUOTES) and any(q in line[1] for q in QUOTES)
            out.append((a, b, got[0], got[1], quoted or bool(near & REPORTING)))
        return out

    def features(self, text: str | None, own: int | None = None, hits: list | None = None) -> list[float]:
        """Counts of a text, of its ``hits`` if they are known; ``own`` is its label while it is among the texts that ``worth`` was learned from."""
        hits = self.spans(text) if hits is None else hits
        plain = [h for h in hits if not h[4]]
        near = {(text[h[0] : h[1]].lower(), h[2], h[3]) for h in plain if h[3]}
        worth = [sum(1.0 if self.worth is None else self.worth.of(*x, own) for x in near if x[2] == e) for e in (1, 2)]
        exact = [h for h in plain if not h[3]]
        return [min(len(exact), 3) / 1.5, *(min(v, 3) / 3 for v in worth), min(len(hits) - len(plain), 3) / 3, math.log1p(len({h[2] for h in exact}))]

    def score(self, texts: list[str | None], hits: list[list] | None = None) -> np.ndarray:
        x = np.array([self.features(t, None, h) for t, h in zip(texts, hits or [None] * len(texts), strict=True)]).reshape(-1, 5)
        return 1 / (1 + np.exp(-np.clip(x @ self.weights + self.bias, -40, 40)))

    def fit(self, texts: list[str], y: np.ndarray, steps: int = 300, prior: float = 0.01) -> None:
        """Logistic regression, held near the prior weights where the texts say little.

        Every term keeps its edits. What a misspelling is worth comes from the rates at which the word itself, and words
        at that distance of that term, stand in texts of either label; a text's own words don't vouch
        for it while weights are learned. Only words whose rate is no higher in label 1 are passed over.
        """
        if len(set(y.tolist())) < 2:
            return
        self.worth = Worth(int((y == 1).sum()), int((y == 0).sum()))
        for text, k in zip(texts, y, strict=True):
            self.worth.add({(w, *got) for w in set(WORD.findall((text or "").lower())) if (got := self.lexicon.find(w)) and got[1]}, int(k))
        x = np.array([self.features(t, int(k)) for t, k in zip(texts, y, strict=True)])
        self.innocent = self.worth.innocent()
        self._known = {}
        start, w, b = self.weights.copy(), self.weights.copy(), self.bias
        weight = np.where(y == 1, 0.5 / max(1, (y == 1).sum()), 0.5 / max(1, (y == 0).sum()))
        for _ in range(steps):
            p = 1 / (1 + np.exp(-np.clip(x @ w + b, -40, 40)))
            r = (p - y) * weight
            w -= 2.0 * (x.T @ r + prior * (w - start))
            b -= 2.0 * r.sum()
        self.weights, self.bias = w, float(min(b, -1.5))


def trained(docs: DataFrame, labels: DataFrame, most_rows: int, modulus: int, remainder: int) -> Detector:
    rows = labelled_sample(docs, labels, "toxic", ~fold(F.col("doc_id"), modulus, remainder), most_rows).select("text", "label").toPandas()
    texts, y = rows["text"].tolist(), rows["label"].to_numpy(dtype=int)
    order = sorted(range(len(texts)), key=lambda k: (len(texts[k]), texts[k], y[k]))  # rows come in any order
    texts, y = [texts[k] for k in order], y[order]
    detector = Detector(mine(texts, y) if len(texts) else {})
    if texts:
        detector.fit(texts, y)
    return detector


def score(docs: DataFrame, labels: DataFrame, most_rows: int = 4000, modulus: int = 3, remainder: int = 1, cut: float = 0.7) -> DataFrame:
    """Score every whole text; one row per input row.

    Lexicon and weights come from at most ``most_rows`` labelled documents outside
    the held-out fold. Null and empty texts have no hits and get the lowest score;
    repeated rows give a row each; an empty table gives none; without usable labels nothing
    is toxic. Only ``doc_id`` and ``text`` are read.
    """
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    detector = trained(docs, labels, most_rows, modulus, remainder)

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = batch.column(1).to_pylist()
        hits = [detector.spans(t) for t in texts]
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(detector.score(texts, hits), pa.float64()), pa.array(list(map(len, hits)), pa.int64())], ["doc_id", "score", "n_hits"])

    scored = map_batches(docs, one, "doc_id long, score double, n_hits long", rows=512)
    return scored.select("doc_id", fold(F.col("doc_id"), modulus, remainder).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"), "n_hits")


def spans(docs: DataFrame, detector: Detector) -> DataFrame:
    """Where the hits are: one row per hit."""

    def run(batches):
        for batch in batches:
            rows = [(i, *h) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for h in detector.spans(t)]
            yield pa.RecordBatch.from_pylist([dict(zip(("doc_id", "start", "stop", "term", "edits", "quoted"), r, strict=True)) for r in rows], pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("stop", pa.int64()), ("term", pa.string()), ("edits", pa.int32()), ("quoted", pa.bool_())]))

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, start long, stop long, term string, edits int, quoted boolean")
