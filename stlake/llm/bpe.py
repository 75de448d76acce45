"""Byte-level BPE as a bounded-lookahead streaming transducer, and its inverse.

Encoding. A byte string's BPE result is the only token sequence in which every
neighbouring pair is stable, that is, encodes to itself when its two tokens
are joined. So the last token of each prefix follows from those of shorter prefixes: of the
vocabulary entries that end there (an automaton with failure links finds them), the one
that is stable behind the last token of what stands before it.

Lookahead. What comes later can change what is already there only by merges that touch each other
from right to left, each of a later place in the merge list than the one before. One pass
over the list from its end finds how many bytes such a chain can span at most. Boundaries further
back than that are final, so their tokens are emitted, and only the bytes after them are kept.

Decoding. Ids are turned to bytes block by block, and bytes to text by a
state machine that holds back an incomplete UTF-8 sequence (at most three bytes).
"""

from __future__ import annotations

import codecs
import hashlib
import json
import os
import sys
import unicodedata
from array import array
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import regex
import tokenizers
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stlake.llm.common import map_batches

#: The pre-tokenisation pattern of byte-level BPE.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
BOUNDARY = -1
#: Bound of the automaton's table of moves.
MOST_MOVES = 2_000_000


def byte_symbols() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


def strange(s: str) -> bool:
    """Whether a text holds code points that are newer than this Python's tables; releases of Unicode disagree on their classes."""
    if s.isascii() or s.isprintable() or "".join(s.split()).isprintable():
        return False
    return any(unicodedata.category(c) == "Cn" for c in s)


class Merges:
    """Vocabulary and merge list of one tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        symbols = byte_symbols()
        vocab, special = spec["model"]["vocab"], {t["content"]: t["id"] for t in spec["added_tokens"]}
        bytes_of = [b""] * (1 + max([*vocab.values(), *special.values()]))
        for s, i in vocab.items():
            if s not in special:
                bytes_of[i] = bytes(symbols[c] for c in s)
        for s, i in special.items():
            bytes_of[i] = s.encode("utf-8")
        pairs = [tuple(p if isinstance(p, list) else p.split(" ")) for p in spec["model"]["merges"]]
        self._fill(bytes_of, [(vocab[x], vocab[y], vocab[x + y]) for x, y in pairs], special)

    @classmethod
    def of(cls, alphabet: bytes, pairs: list[tuple[bytes, bytes]]) -> Merges:
        """A merge list given as byte strings; ids follow the list."""
        self = cls.__new__(cls)
        bytes_of = [*(bytes([c]) for c in alphabet)]
        for x, y in pairs:
            if x + y not in bytes_of:
                bytes_of.append(x + y)
        at = {b: i for i, b in enumerate(bytes_of)}
        self._fill(bytes_of, [(at[x], at[y], at[x + y]) for x, y in pairs], {})
        return self

    def _fill(self, bytes_of: list[bytes], merges: list[tuple[int, int, int]], special: dict[str, int]) -> None:
        self.bytes_of, self.special, self.merges = bytes_of, special, merges
        named = set(special.values())
        self.id_of = {b: i for i, b in enumerate(bytes_of) if b and i not in named}
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        #: Place in the merge list at which a token is made (bytes: -1), and its two parts.
        self.made_at = [-1] * len(bytes_of)
        self.parts: list[tuple[int, int]] = [(i, i) for i in range(len(bytes_of))]
        for n, (x, y, token) in enumerate(merges):
            self.rank[x, y] = (n, token)
            if self.made_at[token] < 0:
                self.made_at[token], self.parts[token] = n, (x, y)
        self.longest = max(map(len, self.id_of))
        self.lookahead = self._lookahead()

    def _lookahead(self) -> int:
        """Bytes after which a boundary is final whatever follows.

        ``reach[x]``: how far to the left of a token x it can matter, by merges of later places than the one
        looked at, whether x is there. A merge (a, x) passes that on to a, whose length is added;
        a merge (x, d) to the token it makes, which begins where x does.
        """
        reach, most = [0] * len(self.bytes_of), 0
        for n in range(len(self.merges) - 1, -1, -1):
            left, right, token = self.merges[n]
            if self.made_at[left] >= n or self.made_at[right] >= n:
                raise ValueError("a merge stands before the merges that make its parts")
            on = max(reach[left], reach[token])
            far = len(self.bytes_of[left]) + on
            most = max(most, far)
            reach[left], reach[right] = on, max(reach[right], far)
        return max(most, self.longest)

    def merge(self, ids: list[int]) -> list[int]:
        """Merges in rank order until none applies: the definition, used on token pairs."""
        ids = list(ids)
        while len(ids) > 1:
            best = min(((self.rank[p], k) for k in range(len(ids) - 1) if (p := (ids[k], ids[k + 1])) in self.rank), default=None)
            if best is None:
                break
            (_, made), _ = best
            pair, out, k = (ids[best[1]], ids[best[1] + 1]), [], 0
            while k < len(ids):
                if k + 1 < len(ids) and (ids[k], ids[k + 1]) == pair:
                    out.append(made)
                    k += 2
                else:
                    out.append(ids[k])
                    k += 1
            ids = out
        return ids

    def define(self, data: bytes) -> list[int]:
        return self.merge([self.id_of[bytes([b])] for b in data])


class Transducer:
    """Left-to-right encoder of pre-tokens.

    ``feed`` takes bytes of one pre-token and gives the ids that became final; ``finish`` gives the rest and starts anew.
    Kept are the automaton's node and the last token of each prefix since the last
    final boundary, at most ``keep`` of them after a call, so memory doesn't grow with the pre-token.
    """

    def __init__(self, merges: Merges):
        self.m = merges
        self.stable: dict[int, bool] = {}
        self.own: set[int] = set()
        self.sizes = [len(b) for b in merges.bytes_of]
        #: A boundary this far back is final, and no entry that ends later reaches over it.
        self.keep = 2 * merges.lookahead
        self._automaton()
        self._restart()

    def _automaton(self) -> None:
        """Trie of the vocabulary with failure links; ``ends``: entries that end at a node, longest first."""
        self.go: dict[int, int] = {}
        kids: list[list[tuple[int, int]]] = [[]]
        entry = [-1]
        for data, token in self.m.id_of.items():
            node = 0
            for byte in data:
                to = self.go.get(node << 8 | byte)
                if to is None:
                    to = self.go[node << 8 | byte] = len(kids)
                    kids[node].append((byte, to))
                    kids.append([])
                    entry.append(-1)
                node = to
            entry[node] = token
        self.fail, self.ends = [0] * len(kids), [()] * len(kids)
        level = [0]
        while level:
            below = []
            for node in level:
                for byte, kid in kids[node]:
                    back = self.fail[kid] = self._goto(self.fail[node], byte) if node else 0
                    more = self.ends[back]
                    self.ends[kid] = ((entry[kid], len(self.m.bytes_of[entry[kid]])), *more) if entry[kid] >= 0 else more
                    below.append(kid)
            level = below

    def _goto(self, node: int, byte: int) -> int:
        while node and node << 8 | byte not in self.go:
            node = self.fail[node]
        return self.go.get(node << 8 | byte, 0)

    def _restart(self) -> None:
        self.node, self.lasts = 0, [BOUNDARY]

    def _fits(self, left: int, right: int) -> bool:
        """Whether the two tokens stay as they are when joined; remembered in a bounded table."""
        if len(self.stable) > 500_000:
            self.stable.clear()
        whole = right in self.own or self.m.define(self.m.bytes_of[right]) == [right]
        if whole:
            self.own.add(right)
        fits = self.stable[left << 20 | right] = whole and (left == BOUNDARY or self._undo(left, right))
        return fits

    def _undo(self, left: int, right: int) -> bool:
        """Takes the later-made of two neighbours apart, until a merge over their seam would come first.

        A seam merge beats the right token's own merge at equal rank, since
        the leftmost place goes first; it does not beat the left token's.
        """
        rank, made_at, parts, bar = self.m.rank, self.m.made_at, self.m.parts, 1 << 60
        while True:
            over = rank.get((left, right))
            if over is not None and over[0] < bar:
                return False
            a, b = made_at[left], made_at[right]
            if a < 0 and b < 0:
                return True
            if a > b:
                bar, left = a, parts[left][1]
            else:
                bar, right = b + 1, parts[right][0]

    def _read(self, data: bytes) -> None:
        node, lasts, stable, go, ends = self.node, self.lasts, self.stable, self.go, self.ends
        for byte in data:
            to = go.get(node << 8 | byte)
            if to is None:
                to = self._goto(node, byte)
                if len(go) < MOST_MOVES:
                    go[node << 8 | byte] = to  # shortcuts past the failure links
            node = to
            for token, size in ends[node]:
                left = lasts[-size]
                fits = stable.get(left << 20 | token)
                if fits is None:
                    fits = self._fits(left, token)
                if fits:
                    lasts.append(token)
                    break
            else:
                raise ValueError("a byte is missing from the vocabulary")
        self.node = node

    def _path(self, least: int = 0) -> tuple[int, list[int]]:
        """The last boundary with at least ``least`` bytes behind it, and the tokens before it, by way of the last tokens."""
        lasts, sizes, out = self.lasts, self.sizes, []
        at = len(lasts) - 1
        bar = at - least
        while at > bar:
            at -= sizes[lasts[at]]
        k = at
        while k:
            out.append(lasts[k])
            k -= sizes[lasts[k]]
        out.reverse()
        return at, out

    def feed(self, data: bytes) -> list[int]:
        """Reads on; the ids before the last boundary that lies the lookahead back are final."""
        out: list[int] = []
        for at in range(0, len(data), 4096):
            self._read(data[at : at + 4096])
            if len(self.lasts) > self.keep:
                cut, ids = self._path(self.m.lookahead)
                out += ids
                self.lasts = self.lasts[cut:]  # the first is the last final token
        return out

    def finish(self) -> list[int]:
        out = self._path()[1]
        self._restart()
        return out

    def encode(self, data: bytes) -> list[int]:
        return [*self.feed(data), *self.finish()]


def packed(ids: Iterable[int]) -> bytes:
    """Little-endian unsigned 32-bit integers."""
    out = array("I", ids)
    if sys.byteorder == "big":
        out.byteswap()
    return out.tobytes()


class Codec:
    """Encoder and decoder of texts, with a bounded memory of finished chunks.

    A text is read in windows that end before a single space between non-space characters, where a
    pre-token always begins, or else at the end of a pre-token; ids leave in blocks. So what is held beside the text
    itself depends neither on its length nor on that of its pre-tokens.
    """

    def __init__(self, path: str, memory: int = 300_000, window: int = 1 << 15):
        self.m = Merges(path)
        self.t = Transducer(self.m)
        self.memory, self.window = memory, window
        #: Finished chunks and pre-tokens, and those of the generation before, of which what is asked again is kept.
        self.known: dict[str, bytes] = {}
        self.pre: dict[str, bytes] = {}
        self.old_known: dict[str, bytes] = {}
        self.old_pre: dict[str, bytes] = {}
        self.rx = regex.compile(PATTERN)
        #: Asked for the pre-tokens of chunks with strange code points, so that they are classed as the library does.
        self.library = tokenizers.pre_tokenizers.ByteLevel(add_prefix_space=False)
        names = sorted(self.m.special, key=len, reverse=True)
        self.cut = regex.compile("|".join(map(regex.escape, names))) if names else None

    def _short(self, piece: str) -> bytes:
        """Ids of a pre-token of at most 65 characters, remembered."""
        ids = self.old_pre.get(piece) or packed(self.t.encode(piece.encode("utf-8")))
        if len(self.pre) >= self.memory:
            self.old_pre, self.pre = self.pre, {}
        self.pre[piece] = ids
        return ids

    def _piece(self, text: str, a: int, b: int) -> Iterator[bytes]:
        """Ids of the pre-token from a to b."""
        if b - a <= 64:
            yield self.pre.get(text[a:b]) or self._short(text[a:b])
            return
        for at in range(a, b, 4096):
            ids = self.t.feed(text[at : min(b, at + 4096)].encode("utf-8"))
            if ids:
                yield packed(ids)
        yield packed(self.t.finish())

    def _pieces(self, text: str, a: int, b: int, least: int) -> Iterator[bytes]:
        """Ids of the pre-tokens from a on, up to b or the first that ends at ``least`` or behind it; gives the end last."""
        for start, end in self._spans(text, a, b):
            yield from self._piece(text, start, end)
            if end >= least:
                return end
        return b

    def _spans(self, text: str, a: int, b: int) -> Iterator[tuple[int, int]]:
        if strange(text[a:b]):
            return ((a + start, a + end) for _, (start, end) in self.library.pre_tokenize_str(text[a:b]))
        return (m.span() for m in self.rx.finditer(text, a, b))

    def _chunk(self, chunk: str) -> bytes:
        """Ids of a space and a word, which encode by themselves; short ones are remembered."""
        if len(chunk) > 64:
            return b"".join(self._pieces(" " + chunk, 0, len(chunk) + 1, len(chunk) + 1))
        ids = self.old_known.get(chunk)
        if ids is None:
            get, whole = self.pre.get, " " + chunk
            pieces = [whole[a:b] for a, b in self._spans(whole, 0, len(whole))] if strange(chunk) else self.rx.findall(whole)
            ids = b"".join([get(piece) or self._short(piece) for piece in pieces])
        if len(self.known) >= self.memory:
            self.old_known, self.known = self.known, {}
        self.known[chunk] = ids
        return ids

    def _words(self, part: str) -> bytes:
        """Ids of a stretch without long runs of white space: each space begins a chunk."""
        words = part.split(" ")
        found = list(map(self.known.get, words))
        found[0] = b"".join(self._pieces(words[0], 0, len(words[0]), len(words[0])))
        if None in found:
            for k, ids in enumerate(found):
                if ids is None:
                    found[k] = self._chunk(words[k])
        return b"".join(found)

    def _ordinary(self, text: str, a: int, b: int) -> Iterator[bytes]:
        """Ids of the text from a to b, which holds no added token."""
        while a < b:
            end = a + self.window
            if end >= b:
                end = b
            elif (safe := _SAFE.search(text, max(a, end - 256), end)) is not None:
                end = safe.start() + 1
            else:
                a = yield from self._pieces(text, a, b, end)
                continue
            for m in _RUN.finditer(text, a, end):
                if a < m.start():
                    yield self._words(text[a : m.start()])
                yield from self._pieces(text, *m.span(), m.end())
                a = m.end()
            if a < end:
                yield self._words(text[a:end])
            a = end

    def stream(self, text: str) -> Iterator[bytes]:
        """Ids of a text, block by block, as little-endian unsigned 32-bit integers."""
        at = 0
        if self.cut is not None:
            for m in self.cut.finditer(text):
                yield from self._ordinary(text, at, m.start())
                yield packed([self.m.special[m.group()]])
                at = m.end()
        yield from self._ordinary(text, at, len(text))

    def encode(self, text: str) -> bytes:
        """All ids of a text at once."""
        return b"".join(self.stream(text))

    def decode_stream(self, ids: Sequence[int], block: int = 4096) -> Iterator[str]:
        """Text pieces as they become certain; invalid bytes become U+FFFD."""
        back = Decoder(self.m)
        for k in range(0, len(ids), block):
            yield back.feed(ids[k : k + block])
        yield back.finish()


class Decoder:
    """Ids to text: a state machine that holds back the bytes of an incomplete character."""

    def __init__(self, merges: Merges):
        self._of, self._machine = merges.bytes_of.__getitem__, codecs.getincrementaldecoder("utf-8")("replace")

    def feed(self, ids: Iterable[int]) -> str:
        return self._machine.decode(b"".join(map(self._of, ids)))

    def finish(self) -> str:
        return self._machine.decode(b"", final=True)


#: A single space between non-space characters begins a pre-token, whatever stands around.
_SAFE = regex.compile(r"\S (?=\S)")
#: Runs of white space that may hold a space inside, with the word behind them.
_RUN = regex.compile(r"\s{3,}\S*|\s{2,}\Z")

_CODECS: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    """One codec per worker process and file."""
    path = os.fspath(path)
    if path not in _CODECS:
        _CODECS[path] = Codec(path)
    return _CODECS[path]


SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """Encode and decode every whole text; one row per input row.

    A null text counts as empty (no ids, the hash of nothing). Repeated rows and ids
    give a row each; an empty table gives no rows; other columns are ignored. Ids go block by block to the
    count, the digest and the decoder, and are never held together.
    """

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        c = codec(path)
        n, coded, decoded = [], [], []
        for text in batch.column(1):
            size, ids_digest, text_digest, back = 0, hashlib.sha256(), hashlib.sha256(), Decoder(c.m)
            for block in c.stream(text.as_py() or ""):
                size += len(block) >> 2
                ids_digest.update(block)
                text_digest.update(back.feed(np.frombuffer(block, dtype="<u4").tolist()).encode("utf-8"))
            text_digest.update(back.finish().encode("utf-8"))
            n.append(size)
            coded.append(ids_digest.hexdigest())
            decoded.append(text_digest.hexdigest())
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(coded, pa.string()), pa.array(decoded, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return map_batches(docs.select(F.col("doc_id").cast("long"), "text"), one, SCHEMA, rows=256)


def encoded(docs: DataFrame, path: str) -> DataFrame:
    """The ids themselves, as an array column beside ``doc_id``."""

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        c = codec(path)
        ids = [np.frombuffer(c.encode(t or ""), dtype="<u4").astype(np.int32) for t in batch.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return map_batches(docs.select(F.col("doc_id").cast("long"), "text"), one, "doc_id long, ids array<int>", rows=256)


def decoded(coded: DataFrame, path: str) -> DataFrame:
    """Texts of ``ids`` arrays (the inverse of ``encoded``; null ids give an empty text)."""

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        c = codec(path)
        texts = ["".join(c.decode_stream(ids or [])) for ids in batch.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return map_batches(coded.select(F.col("doc_id").cast("long"), F.col("ids").cast("array<int>")), one, "doc_id long, text string", rows=256)
