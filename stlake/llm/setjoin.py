"""Similarity join of word-shingle sets by chosen paths.

Every set takes, in each of many runs, the tokens whose hash lies under
1 / (lambda |set|): about 1 / lambda per run. Sets that took the same token in the same run meet in
a bucket. Large buckets are split again, and again, by tokens sampled anew along the path; small ones
are compared by brute force. A pair at the threshold survives a split with a known
chance, so the number of runs follows from the target recall.

Buckets only give candidate links (by the overlap of the samples). Their
components are then compared exactly, block by block, so that links are
counted without listing them and copies are never expanded.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from stlake.llm.common import grouped, sifted, stage, tidy
from stlake.llm.graph import components
from stlake.llm.kernels import mix, seeded, shingles, words


def word_sets(texts: list[str], width: int = 5) -> list[np.ndarray]:
    """Distinct shingles of ``width`` words of each text."""
    return shingles(*words(texts), width)


def survival(depth: int, overlap: float = 1.0) -> float:
    """Chance that a pair at the threshold shares a path of ``depth`` tokens in one run (a critical branching process)."""
    q = 1.0
    for _ in range(depth):
        q = 1 - math.exp(-overlap * q)
    return q


def recognised(runs: int, tau: float, least: float) -> float:
    """Chance that of the tokens that the larger set took (about ``runs / tau``) a share of ``least`` is common, where a share ``tau`` of all its tokens is."""
    mean, kept = runs / tau, 0.0
    for k in range(1, int(4 * mean) + 20):
        chance = math.exp(-mean + k * math.log(mean) - math.lgamma(k + 1))
        kept += chance * sum(math.comb(k, j) * tau**j * (1 - tau) ** (k - j) for j in range(math.ceil(least * k - 1e-9), k + 1))
    return kept


def runs_for(recall: float, depth: int, tau: float = 0.8, least: float = 0.42) -> int:
    """Runs after which a pair at the threshold has shared a bucket and been recognised there with the chance ``recall``."""
    runs = 1
    while (1 - (1 - survival(depth)) ** runs) * recognised(runs, tau, least) < recall:
        runs += 1
        if runs > 200:
            raise ValueError("no number of runs reaches the recall at this share")
    return runs


def set_id(s: np.ndarray) -> bytes | None:
    return xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None


def picks(s: np.ndarray, seeds: np.ndarray, lam: float) -> np.ndarray:
    """Children of each seed's node: the sampled tokens' path hashes."""
    bar = np.uint64(min(2**64 - 1, int(2**64 / (lam * len(s))))) if len(s) else np.uint64(0)
    out = []
    with np.errstate(over="ignore"):
        for seed in seeds:
            h = mix(s ^ seed)
            out.append(mix(h[h < bar] + seed))
    return np.concatenate(out) if out else np.empty(0, dtype=np.uint64)


#: Two hashes of id and text, by which a text is found again however many rows share its id.
_KEYS = ("k1", "k2")


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("doc_id", "text").alias("k1"), F.xxhash64("text", "doc_id").alias("k2"))


def _signatures(docs: DataFrame, sets_of: Callable[[list[str]], list[np.ndarray]], runs: int, lam: float) -> DataFrame:
    seeds = seeded(runs, 101)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 96):
                part = batch.slice(at, 96)
                sets = sets_of([t or "" for t in part.column(1).to_pylist()])
                cols = [
                    part.column(0),
                    part.column(2),
                    part.column(3),
                    pa.array([set_id(s) for s in sets], pa.binary()),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([picks(s, seeds, lam).view(np.int64) for s in sets], pa.list_(pa.int64())),
                ]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "k1", "k2", "set_id", "n", "picks"])
        tidy()

    return docs.mapInArrow(run, "doc_id long, k1 long, k2 long, set_id binary, n long, picks array<long>")


def _least(adjacent: np.ndarray) -> np.ndarray:
    """Least index reachable from each row of a symmetric matrix."""
    label = np.arange(len(adjacent))
    while True:
        new = np.minimum(label, np.where(adjacent, label[None, :], len(label)).min(1))
        new = new[new]
        if (new == label).all():
            return label
        label = new


def _incidence(rows: list[np.ndarray]) -> Iterator[np.ndarray]:
    """0/1 matrices, column block by column block, of the tokens that more than one row has."""
    sizes = np.array([len(r) for r in rows])
    flat = np.concatenate(rows)
    token, place, count = np.unique(flat, return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(rows)), sizes)
    shared = count > 1
    column = np.cumsum(shared) - 1
    use = shared[place]
    owner, place = owner[use], column[place[use]]
    order = np.argsort(place, kind="stable")
    owner, place = owner[order], place[order]
    step = max(256, (1 << 21) // max(1, len(rows)))
    for at in range(0, int(shared.sum()), step):
        a, b = np.searchsorted(place, [at, at + step])
        m = np.zeros((len(rows), min(step, int(shared.sum()) - at)), dtype=np.float32)
        m[owner[a:b], place[a:b] - at] = 1
        yield m


def _overlaps(rows: list[np.ndarray], first: int | None = None) -> np.ndarray:
    """Sizes of the intersections of all rows, or of the first ``first`` with the others."""
    n = len(rows)
    total = np.zeros((n, n) if first is None else (first, n - first), dtype=np.float32)
    for m in _incidence(rows):
        total += m @ m.T if first is None else m[:first] @ m[first:].T
    return total


def _bucket_links(least: float):
    """Spanning forest of the candidate links in each bucket, judged by the samples that the sets took."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = [], []
        for group in grouped(batches, 3):
            ids = group.column("set_id").to_pylist()
            if len(ids) < 2:
                continue
            size = np.array(group.column("n").to_pylist())
            taken = [np.unique(np.asarray(x)) for x in group.column("picks").to_pylist()]
            if len(ids) == 2:
                shared = np.array([[0, len(np.intersect1d(*taken, assume_unique=True))]] * 2, dtype=np.float32)
                shared[1] = shared[0, ::-1]
            else:
                shared = _overlaps(taken)
            count = np.array([len(x) for x in taken])
            # the larger set's sample is the one that the overlap is a share of
            base = np.where(size[:, None] >= size[None, :], count[:, None], count[None, :])
            link = shared >= least * base
            np.fill_diagonal(link, False)
            label = _least(link)
            for k in np.flatnonzero(label != np.arange(len(ids))):
                a.append(ids[k])
                b.append(ids[label[k]])
            if len(a) > 20_000:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])
                a, b = [], []
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])

    return run


def _counted(rows: DataFrame) -> DataFrame:
    """Adds the number of sets of each bucket and leaves out buckets of one."""
    counts = rows.groupBy("key").agg(F.count(F.lit(1)).alias("m")).where("m > 1")
    return rows.join(counts, "key")


def _deeper(hot: DataFrame, reps: DataFrame, docs: DataFrame, sets_of, lam: float, level: int) -> DataFrame:
    """Splits hot buckets: each of their sets samples tokens anew along its path."""
    paths = stage(hot.groupBy("set_id").agg(F.collect_list("key").alias("paths")).join(reps.select("set_id", *_KEYS), "set_id"), "paths")
    salt = seeded(level + 1, 977)[level]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 96):
                part = batch.slice(at, 96)
                ids, out, owners = part.column(1).to_pylist(), [], []
                sets = sets_of([t or "" for t in part.column(0).to_pylist()])
                for s, want, paths_ in zip(sets, ids, part.column(2).to_pylist(), strict=True):
                    if set_id(s) == want:
                        with np.errstate(over="ignore"):
                            got = picks(s, mix(np.asarray(paths_).view(np.uint64) ^ salt), lam)
                        out.append(got.view(np.int64))
                        owners += [want] * len(got)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out) if out else [], pa.int64()), pa.array(owners, pa.binary())], ["key", "set_id"])
        tidy()

    return _with_text(paths, docs).select("text", "set_id", "paths").mapInArrow(run, "key long, set_id binary").distinct()


def _with_text(rows: DataFrame, docs: DataFrame) -> DataFrame:
    """Joins the texts of the rows' keys, one of each. Only texts that may be asked for are shuffled, and equal ones are merged before."""
    asked = rows.select(F.col("k1").alias("_k1"))
    wanted = sifted(docs.where(F.col("text").isNotNull()).select(*_KEYS, "text"), "k1", asked).where("_maybe").drop("_maybe")
    return rows.join(wanted.dropDuplicates(list(_KEYS)), list(_KEYS))


#: Sets of a hot bucket that its others are compared with.
PIVOTS = 4
#: Pivots that may be sent to every task at once: some 5 MB.
MOST_BROADCAST_PIVOTS = 20_000


def _settled(hot: DataFrame, reps: DataFrame, most: int, least: float) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Hot buckets to split on; rows (key, p, q, set_id) of buckets that end here; and links (a, b) that tie the rest of those.

    Each set is compared, by the samples that it took, with four pivots of each of its buckets. The pivot with most links ties those; where
    no more than ``most / 2`` sets are left over, only pairs with these can say more, as all pairs of a component are compared exactly later.
    So the tied sets are dealt into parts of about ``most / 2``, and the others go to every part: at most two rows for each one before,
    however large the bucket. Near copies in great number end this way.
    """
    chosen = F.array(*[F.min(F.struct(F.xxhash64("set_id", F.lit(k)).alias("h"), "set_id")).getField("set_id") for k in range(PIVOTS)])
    # a row per bucket: as a list, pivots don't multiply the bucket's rows where these meet them
    pivots = stage(hot.groupBy("key").agg(F.array_sort(F.array_distinct(chosen)).alias("x")), "pivots")
    sent = F.broadcast if PIVOTS * pivots.count() <= MOST_BROADCAST_PIVOTS else lambda df: df
    taken = reps.select("set_id", "n", F.array_distinct("picks").alias("picks"))
    sample = pivots.select(F.explode("x").alias("pivot")).distinct().join(taken.withColumnsRenamed({"set_id": "pivot", "n": "pivot_n", "picks": "pivot_picks"}), "pivot")
    asked = stage(hot.join(sent(pivots), "key"), "asked")
    base = F.size(F.when(F.col("n") >= F.col("pivot_n"), F.col("picks")).otherwise(F.col("pivot_picks")))
    met = asked.groupBy("set_id").agg(F.array_distinct(F.flatten(F.collect_list("x"))).alias("x")).join(taken, "set_id").withColumn("pivot", F.explode("x")).join(sent(sample), "pivot")
    links = stage(met.where(F.size(F.array_intersect("picks", "pivot_picks")) >= least * base).select("set_id", "pivot"), "tied")
    ties = links.groupBy("set_id").agg(F.collect_set("pivot").alias("ties"))
    known = F.transform("x", lambda pivot: F.coalesce(F.array_contains("ties", pivot), F.lit(False))).alias("met")
    told = stage(asked.join(ties, "set_id", "left").select("key", "set_id", "m", known), "told")
    counts = told.groupBy("key", "m").agg(*[F.count_if(F.coalesce(F.get("met", F.lit(k)), F.lit(False))).alias(f"c{k}") for k in range(PIVOTS)])
    most_met = F.greatest(*[F.struct(F.col(f"c{k}").alias("c"), F.lit(k).alias("k")) for k in range(PIVOTS)])
    best = counts.select("key", most_met.alias("b"), (F.col("m") - most_met.getField("c") <= most // 2).alias("ends"))
    named = stage(told.join(sent(best), "key").select("key", "set_id", "m", "b.c", "ends", F.get("met", F.col("b.k")).alias("main")), "judged")
    parts = F.ceil(2 * F.col("c") / most).cast("int")
    own = F.when(F.col("main"), F.array(F.pmod(F.xxhash64("set_id"), parts).cast("int"))).otherwise(F.sequence(F.lit(0), parts - 1))
    ended = named.where(F.col("ends") & (F.col("m") > F.col("c"))).select("key", F.explode(own).alias("own"), "set_id").select("key", (-1 - F.col("own")).alias("p"), F.lit(-1).alias("q"), "set_id")
    return named.where(~F.col("ends")).select("key", "set_id", "m"), ended, links.where("set_id <> pivot").select(F.col("set_id").alias("a"), F.col("pivot").alias("b"))


def candidate_components(docs: DataFrame, reps: DataFrame, sets_of, lam: float, runs_depth: int, most: int, least: float) -> DataFrame:
    """(node, comp) of the sets that chosen paths tie."""
    key_rows = reps.select(F.explode(F.array_distinct("picks")).alias("key"), "set_id")
    live = stage(_counted(key_rows), "live")
    small, hot, level = live.where(F.col("m") <= most), live.where(F.col("m") > most), 1
    buckets = small.select("key", F.lit(0).alias("p"), F.lit(0).alias("q"), "set_id")
    tied = []
    while not hot.isEmpty():
        hot, ended, links = _settled(hot, reps, most, least)
        buckets = buckets.unionByName(ended)
        tied.append(links)
        if level == runs_depth or hot.isEmpty():
            break
        level += 1
        # staged before it is counted, as the count and the join with it would each split the buckets
        live = stage(_counted(stage(_deeper(hot, reps, docs, sets_of, lam, level), f"split{level}")), f"live{level}")
        small, hot = live.where(F.col("m") <= most), live.where(F.col("m") > most)
        buckets = buckets.unionByName(small.select("key", F.lit(0).alias("p"), F.lit(0).alias("q"), "set_id"))
    if not hot.isEmpty():
        # paths end here: compare what is left by blocks, each of bounded size
        parts = F.ceil(F.col("m") / most).cast("int")
        own = hot.withColumn("parts", parts).withColumn("own", F.pmod(F.xxhash64("set_id"), F.col("parts")).cast("int"))
        other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other")
        spread = own.select("key", "own", "set_id", other)
        buckets = buckets.unionByName(spread.select("key", (F.least("own", "other") + 1).alias("p"), (F.greatest("own", "other") + 1).alias("q"), "set_id"))
    dealt = buckets.join(reps.select("set_id", "n", "picks"), "set_id").select("key", "p", "q", "set_id", "n", "picks")
    links = dealt.repartition("key", "p", "q").sortWithinPartitions("key", "p", "q").mapInArrow(_bucket_links(least), "a binary, b binary")
    return components(functools.reduce(DataFrame.unionByName, tied, links))


def _verify(tau: float):
    """Exact links inside a component, or between two of its blocks.

    A row per set: its links weighted by copies, its class where the whole component is here,
    else a neighbour of lower place to span the links found here.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("set_id", "links", "peer")
        for group in grouped(batches, 3):
            ids = group.column("set_id").to_pylist()
            seen: dict[bytes, int] = {}
            for k, i in enumerate(ids):
                seen.setdefault(i, k)
            keep = sorted(seen.values(), key=lambda k: ids[k])
            p, q = group.column("p")[0].as_py(), group.column("q")[0].as_py()
            block = group.column("block").to_pylist()
            copies = group.column("copies").to_pylist()
            if p != q:
                keep.sort(key=lambda k: (block[k] != p, ids[k]))
            sets = [np.asarray(group.column("shingles")[k].values) for k in keep]
            size = np.array([len(s) for s in sets], dtype=np.float64)
            weight = np.array([copies[k] for k in keep], dtype=np.int64)
            ids = [ids[k] for k in keep]
            n = len(ids)
            if n < 2:
                continue
            if p == q:
                shared = _overlaps(sets)
                link = shared >= tau * (size[:, None] + size[None, :] - shared) - 1e-6
                np.fill_diagonal(link, False)
            else:
                first = sum(block[k] == p for k in keep)
                link = np.zeros((n, n), dtype=bool)
                if 0 < first < n:
                    shared = _overlaps(sets, first)
                    part = shared >= tau * (size[:first, None] + size[None, first:] - shared) - 1e-6
                    link[:first, first:], link[first:, :first] = part, part.T
            label = _least(link)
            links = (link * weight[None, :]).sum(1)
            rows = np.flatnonzero((links > 0) | (label != np.arange(n)))
            cols = [pa.array([ids[k] for k in rows], pa.binary()), pa.array(links[rows], pa.int64()), pa.array([ids[label[k]] for k in rows], pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, list(names))

    return run


def exact_links(docs: DataFrame, reps: DataFrame, cand: DataFrame, sets_of, tau: float, block: int) -> DataFrame:
    """(set_id, links, label) of the sets with links: exact counts, and the least set of their class.

    A component of at most ``block`` sets is compared at once. In a larger one sets are dealt by size into ranges whose ends are
    ``1 / tau`` apart, and ranges into blocks; sets can only be similar to those of their own and the neighbouring ranges,
    so only such blocks meet.
    """
    sizes = cand.groupBy("comp").agg(F.count(F.lit(1)).alias("m"))
    size_range = F.floor(F.log(F.col("n").cast("double")) / math.log(1 / tau) + 1e-9).cast("int")
    members = cand.join(sizes, "comp").join(reps.select("set_id", *_KEYS, "copies", "n").withColumnRenamed("set_id", "node"), "node")
    members = members.select(F.col("node").alias("set_id"), "comp", F.when(F.col("m") > block, size_range).otherwise(-2).alias("r"), *_KEYS, "copies")
    members = stage(members, "members")
    parts = members.groupBy("comp", "r").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("parts"))
    w = Window.partitionBy("comp").orderBy("r")  # a row per range of sizes
    near = lambda step: F.when(F.lead("r", step).over(w) == F.col("r") + step, F.lead("parts", step).over(w)).otherwise(0)
    parts = parts.select("comp", "r", "parts", near(-1).alias("below"), near(1).alias("above"))
    first = lambda r: (r + 2).cast("long") * (1 << 32)
    members = members.join(parts, ["comp", "r"]).withColumn("block", first(F.col("r")) + F.pmod(F.xxhash64("set_id"), F.col("parts")))
    blocks = lambda step, n: F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda k: first(F.col("r") + step) + k)).otherwise(F.array().cast("array<bigint>"))
    others = F.concat(blocks(-1, F.col("below")), blocks(0, F.col("parts")), blocks(1, F.col("above")))
    members = members.select("set_id", "comp", others.alias("others"), "block", "copies", *_KEYS)

    def expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 96):
                part = batch.slice(at, 96)
                want = part.column(1).to_pylist()
                sets = sets_of([t or "" for t in part.column(0).to_pylist()])
                good = pa.array([set_id(s) == w for s, w in zip(sets, want, strict=True)], pa.bool_())
                t = pa.RecordBatch.from_arrays([*[part.column(k) for k in range(1, 6)], pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], ["set_id", "comp", "others", "block", "copies", "shingles"])
                yield t.filter(good)
        tidy()

    rows = _with_text(members, docs).select("text", "set_id", "comp", "others", "block", "copies")
    rows = rows.mapInArrow(expand, "set_id binary, comp binary, others array<long>, block long, copies long, shingles array<long>")
    rows = rows.withColumn("other", F.explode("others"))
    rows = rows.select("comp", F.least("block", "other").alias("p"), F.greatest("block", "other").alias("q"), "set_id", "block", "copies", "shingles")
    found = rows.repartition("comp", "p", "q").sortWithinPartitions("comp", "p", "q").mapInArrow(_verify(tau), "set_id binary, links long, peer binary")
    found = stage(found, "links")
    label = components(found.select(F.col("set_id").alias("a"), F.col("peer").alias("b"))).select(F.col("node").alias("set_id"), F.col("comp").alias("label"))
    return found.groupBy("set_id").agg(F.sum("links").alias("links")).join(label, "set_id")


def near_classes(
    docs: DataFrame,
    sets_of: Callable[[list[str]], list[np.ndarray]] = word_sets,
    tau: float = 0.8,
    recall: float = 0.9999,
    depth: int = 3,
    most: int = 1024,
    block: int = 384,
    least: float = 0.42,
) -> DataFrame:
    """doc_id, class_id and n_links of every row: its class of near duplicates and its number of links.

    Documents of Jaccard similarity ``tau`` or more are linked; a class is what links connect, and its id
    the least doc_id in it. Documents with equal sets are copies: they are linked, compared
    once and counted by number. Texts without a word (null, empty, blank) have no links and are their
    own class; a text of fewer than five words is one shingle. Repeated rows are copies and give a
    row each; null ids are kept, and a class of null ids alone has a null id.
    An empty table gives no rows. Columns besides ``doc_id`` and ``text`` are ignored.
    """
    return _classed(docs, sets_of, tau, recall, depth, most, block, least).select("doc_id", "class_id", "n_links")


def _classed(docs: DataFrame, sets_of: Callable[[list[str]], list[np.ndarray]], tau: float, recall: float, depth: int, most: int, block: int, least: float) -> DataFrame:
    """``near_classes`` with each row's ``set_id`` and whether it ``stays``: has the set and id that head its class, or no words."""
    docs = _keyed(docs)
    lam = tau  # overlap by the larger set is at least the Jaccard similarity
    sig = stage(_signatures(docs, sets_of, runs_for(recall, depth, tau, least), lam), "signatures")
    reps = stage(
        sig.where(F.col("set_id").isNotNull()).groupBy("set_id").agg(F.min("doc_id").alias("doc_id"), F.min(F.struct(*_KEYS)).alias("_k"), F.count(F.lit(1)).alias("copies"), F.first("n").alias("n"), F.first("picks").alias("picks")).select("set_id", "doc_id", "_k.*", "copies", "n", "picks"),
        "sets",
    )
    cand = stage(candidate_components(docs, reps, sets_of, lam, depth, most, least), "candidates")
    links = stage(exact_links(docs, reps, cand, sets_of, tau, block), "exact")
    named = reps.select("set_id", "doc_id", "copies").join(links, "set_id", "left").withColumn("label", F.coalesce("label", "set_id"))
    heads = named.groupBy("label").agg(F.min(F.struct(F.isnull("doc_id").alias("none"), "doc_id", "set_id")).alias("head"))
    per_set = named.join(heads, "label").select("set_id", F.col("head.doc_id").alias("class_id"), (F.col("head.set_id") == F.col("set_id")).alias("_head"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    out = sig.select("doc_id", "set_id").join(per_set, "set_id", "left")
    bare = F.col("set_id").isNull()
    stays = bare | (F.col("_head") & F.col("doc_id").eqNullSafe(F.col("class_id")))
    return out.select("doc_id", F.when(bare, F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"), "set_id", stays.alias("stays"))


def _with_set_id(df: DataFrame, sets_of: Callable[[list[str]], list[np.ndarray]]) -> DataFrame:
    """Adds the ``set_id`` of ``_text``, null for a text without words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 96):
                part = batch.slice(at, 96)
                sets = sets_of([t or "" for t in part.column(part.num_columns - 1).to_pylist()])
                ids = pa.array([set_id(s) if len(s) else None for s in sets], pa.binary())
                yield pa.RecordBatch.from_arrays([*part.columns, ids], names=[*part.schema.names, "set_id"])
        tidy()

    return df.mapInArrow(run, T.StructType([*df.schema.fields, T.StructField("set_id", T.BinaryType())]))


def one_of_each(docs: DataFrame, sets_of: Callable[[list[str]], list[np.ndarray]] = word_sets, tau: float = 0.8, recall: float = 0.9999, depth: int = 3, most: int = 1024, block: int = 384, least: float = 0.42) -> DataFrame:
    """One row of each class (of its least id), as it came.

    Rows that share an id, or have none, are told apart by their sets: one row stays of the set that heads a class.
    Texts without words are their own class; of equal ones under one id one stays. An empty table gives none.
    """
    rows = stage(_classed(docs, sets_of, tau, recall, depth, most, block, least).select("doc_id", "set_id", "stays"), "classes")
    state = stage(rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("rows"), F.max("stays").alias("stays")).where("rows > 1 or not stays"), "ids")
    tie = F.expr("_id <=> doc_id")
    ids = state.withColumnRenamed("doc_id", "_id")
    docs_cols = [F.col(f"`{c}`") for c in docs.columns]
    packed = docs.select(F.struct(*docs_cols).alias("_row"), F.col("doc_id").cast("long").alias("doc_id"))
    gone = ids.where(~F.col("stays")).select("_id")
    # most rows are surely not gone, and need no join
    doubt = sifted(packed, "doc_id", gone)
    kept = doubt.where(~F.col("_maybe")).unionByName(doubt.where("_maybe").join(gone, tie, "left_anti")).drop("_maybe")
    shared = ids.where(F.col("stays") & (F.col("rows") > 1)).select("_id")
    if not shared.isEmpty():
        several = _with_set_id(kept.join(shared, tie, "left_semi").withColumn("_text", F.col("_row.text")), sets_of)
        heads = rows.where("stays").select(F.col("doc_id").alias("_id"), F.col("set_id").alias("_set")).distinct()
        several = several.join(heads, tie & F.expr("_set <=> set_id"), "left_semi")
        several = several.withColumn("_text", F.when(F.col("set_id").isNull(), F.col("_text"))).dropDuplicates(["doc_id", "set_id", "_text"]).drop("_text", "set_id")
        kept = kept.join(shared, tie, "left_anti").unionByName(several)
    return kept.select("_row.*")
