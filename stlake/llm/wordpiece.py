"""Greedy longest-match token counts in linear time.

The vocabulary's trie gets, for each node, a failure link and the number of
tokens that taking the link pops. A word is read once: where the trie
has no edge, the link is followed and its count added. No piece is ever built.
"""

from __future__ import annotations

import json
import unicodedata

import pyarrow as pa
import regex
import tokenizers
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stlake.llm.bpe import byte_symbols, strange
from stlake.llm.common import map_batches

MARK = "</w>"


class Automaton:
    """Longest-match counter for the pieces of ``starts`` (which begin a word) and ``inner`` (which continue it).

    A node is a piece's beginning, in one of the two tries. ``fail[n]`` is where reading goes on after
    the longest pieces at the head of n's string are popped, ``pops[n]`` their number; ``fail`` is
    -1 where no piece heads the string, and then the word is unknown.
    """

    def __init__(self, starts: set[str], inner: set[str]):
        self.kids: list[dict[str, int]] = [{}, {}]
        self.piece = [False, False]
        for root, pieces in ((0, starts), (1, inner)):
            for p in sorted(pieces):
                node = root
                for c in p:
                    if c not in self.kids[node]:
                        self.kids[node][c] = len(self.kids)
                        self.kids.append({})
                        self.piece.append(False)
                    node = self.kids[node][c]
                self.piece[node] = True
        n = len(self.kids)
        self.fail, self.pops = [-1] * n, [0] * n
        layer = [0, 1]
        while layer:  # by depth, so that links of shorter strings are known
            below = []
            for parent in layer:
                for c, kid in self.kids[parent].items():
                    below.append(kid)
                    if self.piece[kid]:
                        self.fail[kid], self.pops[kid] = 1, 1
                        continue
                    node, popped = self.fail[parent], self.pops[parent]
                    while node >= 0 and c not in self.kids[node]:
                        popped += self.pops[node]
                        node = self.fail[node] if node > 1 else -1
                    if node >= 0:
                        self.fail[kid], self.pops[kid] = self.kids[node][c], popped
            layer = below

    def count(self, word: str) -> int:
        """Pieces of a word; an unknown word counts as one."""
        node, total, kids, fail, pops = 0, 0, self.kids, self.fail, self.pops
        for c in word:
            to = kids[node].get(c)
            while to is None:
                if node < 2:
                    return 1
                total += pops[node]
                node = fail[node]
                if node < 0:
                    return 1
                to = kids[node].get(c)
            node = to
        while node > 1:
            total += pops[node]
            node = fail[node]
        return total if node == 1 else 1

    def greedy(self, word: str, starts: set[str], inner: set[str]) -> int:
        """The same by definition: the longest piece again and again."""
        at, total = 0, 0
        while at < len(word):
            pieces = inner if at else starts
            end = next((e for e in range(len(word), at, -1) if word[at:e] in pieces), None)
            if end is None:
                return 1
            at, total = end, total + 1
        return total


def byte_pieces(path: str) -> tuple[set[str], set[str]]:
    """Pieces of a word-end byte-level vocabulary, as (any place, any place): a word is its byte symbols and a mark for its end."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    special = {t["content"] for t in spec["added_tokens"]}
    pieces = {p.removesuffix(MARK) + "\0" if p.endswith(MARK) else p for p in spec["model"]["vocab"] if p not in special}
    return pieces, pieces


#: The words of the vocabulary file's pre-tokeniser.
WORDS = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
CONTROLS = regex.compile(r"[\x1c-\x1f]")


def normal(chunk: str) -> str:
    """The file's normaliser: composed, lower case character by character."""
    return unicodedata.normalize("NFC", chunk).replace("\u03a3", "\u03c3").lower()


class Counter:
    """Counts of whole texts, with the counts of seen chunks kept in a table of bounded size."""

    def __init__(self, path: str, memory: int = 500_000):
        self.starts, self.inner = byte_pieces(path)
        self.automaton = Automaton(self.starts, self.inner)
        self.memory = memory
        self.known: dict[str, tuple[int, int]] = {}
        with open(path, encoding="utf-8") as f:
            self.special = [t["content"] for t in json.load(f)["added_tokens"]]
        self.cut = regex.compile("|".join(map(regex.escape, self.special)) or r"(?!)")
        self.symbol = {b: s for s, b in byte_symbols().items()}
        self.library = tokenizers.Tokenizer.from_file(path)

    def spell(self, word: str) -> str:
        return "".join([self.symbol[b] for b in word.encode("utf-8", "surrogatepass")]) + "\0"

    def _chunk(self, chunk: str) -> tuple[int, int]:
        """Pieces and words of a run of non-space."""
        if strange(chunk):
            # classes and cases of new code points are the library's
            parts = [w + "\0" for w, _ in self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(chunk))]
        else:
            parts = [self.spell(w) for w in WORDS.findall(normal(chunk))]
        got = sum(map(self.automaton.count, parts)), len(parts)
        if len(chunk) <= 64:
            if len(self.known) >= self.memory:
                self.known.clear()
            self.known[chunk] = got
        return got

    def count(self, text: str | None) -> tuple[int, int]:
        """Pieces and words of a text; an added token's string counts as one of each."""
        if not text:
            return 0, 0
        if any(s in text for s in self.special):
            parts = self.cut.split(text)
            got = [self.count(p) for p in parts]
            return sum(a for a, _ in got) + len(parts) - 1, sum(b for _, b in got) + len(parts) - 1
        # white space as Unicode has it; four control characters are no white space there
        chunks = regex.split(r"\s+", text) if CONTROLS.search(text) else text.split()
        got = list(map(self.known.get, chunks))
        if None in got:
            got = [n or self._chunk(c) for n, c in zip(got, chunks, strict=True)]
        return sum([n[0] for n in got]), sum([n[1] for n in got])


_COUNTERS: dict[str, Counter] = {}


def counter(path: str) -> Counter:
    if path not in _COUNTERS:
        _COUNTERS[path] = Counter(path)
    return _COUNTERS[path]


def count(docs: DataFrame, path: str) -> DataFrame:
    """Tokens and words of every whole text; one row per input row.

    Texts are composed and lower-cased, and cut into contractions, runs of letters, single digits and runs of other signs, as
    the vocabulary file says; each word is matched greedily over its bytes and a word-end mark. Null and empty texts have 0 tokens; repeated rows give a row each;
    an empty table gives none; other columns are ignored.
    """

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        c = counter(path)
        got = [c.count(t) for t in batch.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array([a for a, _ in got], pa.int64()), pa.array([b for _, b in got], pa.int64())], ["doc_id", "n_tokens", "n_words"])

    return map_batches(docs.select(F.col("doc_id").cast("long"), "text"), one, "doc_id long, n_tokens long, n_words long", rows=512)
