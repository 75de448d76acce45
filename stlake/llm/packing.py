"""Best-fit packing by a grouping genetic algorithm on islands.

Items are dealt by row into groups of bounded size. For each group several
islands evolve packings of its lengths: the population starts from best-fit
decreasing and shuffled best fits; crossover injects whole well-filled bins of one parent into
another, drops the bins that then hold an item twice, and places what was displaced: in exchange for shorter
items where that fills a bin, else by best fit.
Between epochs each island receives its neighbour's elite. An island rests as
soon as it meets the lower bound, the summed lengths over the capacity.
"""

from __future__ import annotations

import bisect
import random
import zlib
from collections.abc import Iterable

import numpy as np
import pandas as pd
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stlake.llm.bpe import PATTERN, Merges, codec, strange
from stlake.llm.common import map_batches, stage, tidy

CAPACITY = 2048
END_ID = 0
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"

_ENCODERS: dict[str, tiktoken.Encoding] = {}


def encoder(path: str) -> tiktoken.Encoding:
    """The tokenizer file's vocabulary in a rank-based encoder, which gives the same ids.

    That holds where ids follow the merge list, which is checked.
    """
    if path not in _ENCODERS:
        m = Merges(path)
        made = [i for i, n in sorted(enumerate(m.made_at), key=lambda x: x[1]) if n >= 0]
        if made != sorted(made):
            raise ValueError("ids don't follow the merge list")
        _ENCODERS[path] = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=m.id_of, special_tokens=m.special)
    return _ENCODERS[path]


def ids_of(enc: tiktoken.Encoding, path: str, text: str) -> np.ndarray:
    """Ids of a text; with code points that releases of Unicode class differently, by the transducer, which asks the library for them."""
    if strange(text):
        return np.frombuffer(codec(path).encode(text), dtype="<u4")
    return enc.encode_to_numpy(text, allowed_special="all")


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY) -> DataFrame:
    """Token pieces of every whole text, each followed by the end id; only the first piece of a long one may be shorter."""

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        enc, rows = encoder(path), []
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            ids = np.append(ids_of(enc, path, text or ""), END_ID).astype("<u4")
            at, n = 0, len(ids)
            end = n if n <= capacity else n % capacity or capacity
            k = 0
            while at < n:
                rows.append((doc, k, at, end - at, zlib.crc32(ids[at:end].tobytes())))
                at, end, k = end, end + capacity, k + 1
        cols = list(zip(*rows, strict=True)) or [(), (), (), (), ()]
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return map_batches(docs.select(F.col("doc_id").cast("long"), "text"), one, PIECES, rows=256)


#: A sequence: how full it is, and its items.
Bin = tuple[int, list[int]]
Packing = list[Bin]


class Bins:
    """Bins by free space; the tightest that takes an item is found by the lowest set bit above its length."""

    def __init__(self, capacity: int):
        self.capacity, self.free, self.mask = capacity, [[] for _ in range(capacity + 1)], 0
        self.bins: list[list[int]] = []
        self.room: list[int] = []

    def _offer(self, b: int) -> None:
        room = self.room[b]
        self.free[room].append(b)
        self.mask |= 1 << room

    def open(self, items: list[int], filled: int) -> None:
        self.bins.append(items)
        self.room.append(self.capacity - filled)
        self._offer(len(self.bins) - 1)

    def put(self, item: int, length: int) -> None:
        above = self.mask >> length
        if not above:
            self.open([item], length)
            return
        room = length + (above & -above).bit_length() - 1
        b = self.free[room].pop()
        if not self.free[room]:
            self.mask &= ~(1 << room)
        self.bins[b].append(item)
        self.room[b] = room - length
        self._offer(b)

    def packing(self) -> Packing:
        return [(self.capacity - room, items) for room, items in zip(self.room, self.bins, strict=True)]


def best_fit(order: Iterable[int], lengths: list[int], capacity: int) -> Packing:
    bins = Bins(capacity)
    for i in order:
        bins.put(i, lengths[i])
    return bins.packing()


def fitness(packing: Packing, capacity: int) -> float:
    """Mean squared fill: of two packings with as many bins, the one with fuller full bins is better."""
    return sum([filled * filled for filled, _ in packing]) / (max(1, len(packing)) * capacity * capacity)


def settle(kept: Packing, displaced: list[int], lengths: list[int], capacity: int) -> Packing:
    """A packing of the kept bins and the displaced items.

    First a bin with room gives an item for the longest displaced one that fits in its place, if that is longer: bins become
    fuller, and shorter items are left, which are easier to place. Then the rest is best-fitted, longest first.
    """
    loose = sorted([(lengths[i], i) for i in displaced])
    bins = Bins(capacity)
    for filled, items in kept:
        room = capacity - filled
        if room and loose:
            items = list(items)
            for k, i in enumerate(items):
                at = bisect.bisect_right(loose, (lengths[i] + room, len(lengths))) - 1
                if at >= 0 and loose[at][0] > lengths[i]:
                    longer, j = loose.pop(at)
                    room -= longer - lengths[i]
                    items[k] = j
                    bisect.insort(loose, (lengths[i], i))
                    if not room:
                        break
        # a full bin takes no more, so it need not be a copy
        bins.open(list(items) if room else items, capacity - room)
    for length, i in reversed(loose):
        bins.put(i, length)
    return bins.packing()


def cross(a: Packing, b: Packing, lengths: list[int], capacity: int, rng: random.Random) -> Packing:
    """Child of two packings: some of a's best-filled bins whole, b's bins free of their items, the rest displaced and placed anew."""
    ranked = sorted(a, key=_fill, reverse=True)[: max(1, len(a) // 2)]
    kept = [x for x in ranked if rng.random() < 0.7] or ranked[:1]
    taken = {i for _, items in kept for i in items}
    displaced = []
    for x in b:
        if taken.isdisjoint(x[1]):
            kept.append(x)
        else:
            displaced += [i for i in x[1] if i not in taken]
    return settle(kept, displaced, lengths, capacity)


def _fill(x: Bin) -> int:
    return x[0]


def mutate(a: Packing, lengths: list[int], capacity: int, rng: random.Random) -> Packing:
    """Empties the worst-filled bins and some others, and places their items anew."""
    ranked = sorted(a, key=_fill)
    worst = max(2, len(a) // 50)
    drop = set(rng.sample(range(len(a)), max(1, len(a) // 50)))
    out = [k < worst or k in drop for k in range(len(a))]
    return settle([x for x, gone in zip(ranked, out, strict=True) if not gone], [i for x, gone in zip(ranked, out, strict=True) if gone for i in x[1]], lengths, capacity)


def evolve(lengths: list[int], capacity: int, seed: int, guests: list[Packing], population: int = 6, generations: int = 30, patience: int = 6, crossing: bool = True) -> tuple[Packing, int]:
    """The best packing that one island finds in one epoch, and the generations it took; ``guests`` begin its first population, else best-fit decreasing.

    It ends at the lower bound, after ``patience`` generations without a better packing, or after ``generations``.
    """
    if not lengths:
        return [], 0
    rng = random.Random(seed)
    least = -(-sum(lengths) // capacity)
    order = sorted(range(len(lengths)), key=lambda i: -lengths[i])
    ranked = lambda packings: sorted([(len(p), -fitness(p, capacity), k, p) for k, p in enumerate(packings)])
    people = guests or [best_fit(order, lengths, capacity)]
    while len(people) < population and min(map(len, people)) > least:
        shuffled = sorted(order, key=lambda i: -lengths[i] * rng.uniform(0.8, 1.25))
        people.append(best_fit(shuffled, lengths, capacity))
    people = [p for *_, p in ranked(people)]
    ran, stale = 0, 0
    while ran < generations and stale < patience and len(people[0]) > least:
        children = []
        for k in range(len(people)):
            a, b = (people[0], people[k]) if k else (people[-1], people[0])
            children.append(mutate(cross(a, b, lengths, capacity, rng) if crossing else people[k], lengths, capacity, rng))
            if len(children[-1]) <= least:
                break
        before = len(people[0])
        people = [p for *_, p in ranked([*people, *children])][:population]
        ran, stale = ran + 1, 0 if len(people[0]) < before else stale + 1
    return people[0], ran


def _coded(packing: Packing) -> tuple[list[int], list[int]]:
    return [i for _, items in packing for i in items], [len(items) for _, items in packing]


def _decoded(items: list[int], sizes: list[int], lengths: list[int]) -> Packing:
    out, at = [], 0
    for n in sizes:
        own = list(map(int, items[at : at + n]))
        out.append((sum([lengths[i] for i in own]), own))
        at += n
    return out


def pack(made: DataFrame, capacity: int = CAPACITY, group_rows: int = 3_000, islands: int = 3, epochs: int = 3) -> DataFrame:
    """Places every piece; adds ``sequence_id``, ``offset``, and of its group ``generations`` (run on all islands) and ``bins_saved`` (against best-fit decreasing).

    ``made``: rows of ``pieces`` (lengths 1 to ``capacity``). Rows are dealt by their place in the staged table, so that repeated
    ones are spread, into groups of about ``group_rows``, whatever the table's size; a group wastes less than one bin by being apart.
    Equal lengths are interchangeable, so islands see sorted lengths only. Where best-fit decreasing meets the lower bound
    nothing is left to evolve. An empty table gives no rows.
    """
    made = stage(made.withColumn("_row", F.monotonically_increasing_id()), "pieces")
    n = made.count()
    groups = max(1, -(-n // group_rows))
    dealt = made.withColumn("grp", F.pmod(F.xxhash64("_row"), F.lit(groups)).cast("int"))
    lengths = dealt.where(F.col("length") < capacity).groupBy("grp").agg(F.array_sort(F.collect_list(F.col("length").cast("int"))).alias("lengths"))
    keep = "grp int, island int, lengths array<int>, items array<int>, sizes array<int>, ran int, fit double"

    def begin(frames):
        for f in frames:
            rows = []
            for grp, own in zip(f["grp"], f["lengths"], strict=True):
                own = list(map(int, own))
                found = best_fit(range(len(own) - 1, -1, -1), own, capacity)
                rows.append((grp, 0, own, *_coded(found), 0, fitness(found, capacity)))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in keep.split(", ")])
        tidy()

    def epoch(k: int):
        def run(frames):
            for f in frames:
                rows = []
                for r in f.itertuples(index=False):
                    own = list(map(int, r.lengths))
                    guests = [_decoded(i, s, own) for i, s in ((r.items, r.sizes), (r.guest_items, r.guest_sizes)) if len(s)]
                    best, ran = evolve(own, capacity, 1_000_003 * k + 8_191 * r.grp + r.island, guests)
                    rows.append((r.grp, r.island, own, *_coded(best), r.ran + ran, fitness(best, capacity)))
                yield pd.DataFrame(rows, columns=[c.split()[0] for c in keep.split(", ")])
            tidy()

        return run

    first = stage(lengths.mapInPandas(begin, keep), "first")
    least = F.ceil(F.aggregate("lengths", F.lit(0).cast("long"), lambda total, n: total + n) / capacity)
    none = F.array().cast("array<int>")
    state = first.where(F.size("sizes") > least).drop("island", "fit").withColumns({"island": F.explode(F.sequence(F.lit(0), F.lit(islands - 1))), "guest_items": none, "guest_sizes": none})
    done, n_open = first, state.count()
    if n_open:
        for k in range(epochs):
            state = stage(state.repartition(-(-n_open // 2), "grp", "island").mapInPandas(epoch(k), keep), f"epoch{k}")
            if k + 1 < epochs:
                elites = state.select("grp", F.pmod(F.col("island") + 1, F.lit(islands)).alias("island"), F.col("items").alias("guest_items"), F.col("sizes").alias("guest_sizes"))
                state = state.drop("fit").join(elites, ["grp", "island"])
        done = first.unionByName(state)
    rank = F.struct(F.size("sizes"), -F.col("fit"), F.col("island"))
    best = done.groupBy("grp").agg(F.min_by(F.struct("items", "sizes"), rank).alias("b"), F.sum("ran").alias("ran"), F.max(F.size("sizes")).alias("first")).select("grp", "b.*", "ran", "first")

    def place(rows: pd.DataFrame, found: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["length", "doc_id", "piece", "_row"], kind="stable", ignore_index=True)
        n_short = int((rows["length"] < capacity).sum())
        bin_of, offset = np.arange(len(rows)), np.zeros(len(rows), dtype=np.int64)
        lengths = rows["length"].to_numpy()
        rows["generations"], rows["bins_saved"] = 0, 0
        if n_short:
            sizes = np.asarray(found["sizes"].iloc[0])
            items = np.asarray(found["items"].iloc[0])
            bin_of[items] = np.repeat(np.arange(len(sizes)), sizes)
            run = np.cumsum(lengths[items]) - lengths[items]
            first = np.cumsum(sizes) - sizes
            offset[items] = run - np.repeat(run[first], sizes)
            bin_of[n_short:] = len(sizes) + np.arange(len(rows) - n_short)
            rows["generations"], rows["bins_saved"] = found["ran"].iloc[0], found["first"].iloc[0] - len(sizes)
        rows["sequence_id"] = rows["grp"].astype("int64") * (1 << 32) + bin_of
        rows["offset"] = offset
        return rows[["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "generations", "bins_saved"]]

    return dealt.groupBy("grp").cogroup(best.groupBy("grp")).applyInPandas(place, f"{PIECES}, sequence_id long, offset long, generations long, bins_saved long")


def packed(docs: DataFrame, path: str) -> DataFrame:
    """Pieces of all documents and their places in sequences of at most 2048 tokens; one row per piece.

    A null or empty text is the end id alone. Repeated rows and ids are pieces of their own.
    Ties of length are broken by id. An empty table gives no rows; other columns are ignored.
    """
    return pack(pieces(docs, path))
