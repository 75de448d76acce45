"""Document fingerprints of spot signatures.

A spot is a common word (the anchor) with the chain of content words that follow it. A
document's fingerprint is its set of spots. Sets can only be alike if their sizes
are, so they are dealt by size, and a comparison ends as soon as the size or the
rest of the sets rules the threshold out.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stlake.llm.common import grouped, stage
from stlake.llm.graph import components
from stlake.llm.kernels import mix, separators, words

#: Anchors: frequent words of four languages (public common knowledge).
ANCHORS = (
    "the", "a", "an", "is", "are", "was", "of", "and", "to", "in", "that", "for", "it", "on", "with", "by", "be", "this", "not",
    "der", "die", "das", "und", "ist", "von", "mit", "auf", "ein", "eine", "den", "dem", "zu", "im", "des", "für",
    "le", "la", "les", "de", "et", "un", "une", "est", "que", "qui", "dans", "pour", "du", "par", "sur", "en",
    "el", "los", "las", "y", "del", "por", "con", "se", "una", "su", "no", "para", "al",
)
CHAIN = 3
_PUNCTUATION = bytes(b for b in range(33, 127) if not chr(b).isalnum())
_SEP = separators(_PUNCTUATION)


def _anchors() -> np.ndarray:
    hashes, _ = words([" ".join(ANCHORS)], _SEP, lower=True)
    return np.unique(hashes)


_ANCHOR_HASHES = _anchors()


def spots(texts: list[str]) -> list[np.ndarray]:
    """Sorted distinct 32-bit spots of each text; a text with words but no spot has the chains after every word."""
    hashes, bounds = words(texts, _SEP, lower=True)
    n = len(hashes)
    out = [np.empty(0, dtype="<u4")] * len(texts)
    if not n:
        return out
    found = np.searchsorted(_ANCHOR_HASHES, hashes)
    anchor = _ANCHOR_HASHES[np.minimum(found, len(_ANCHOR_HASHES) - 1)] == hashes
    owner = np.repeat(np.arange(len(texts)), np.diff(bounds))

    def chains(at: np.ndarray, links: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Hash of each word of ``at`` with the next words among ``links`` in the same text, and whether it has any."""
        with np.errstate(over="ignore"):
            h = mix(hashes[at])
            k = np.searchsorted(links, at, side="right")
            any_link = np.zeros(len(at), dtype=bool)
            for step in range(CHAIN):
                inside = k + step < len(links)
                to = links[np.minimum(k + step, len(links) - 1)] if len(links) else np.zeros(len(at), dtype=np.int64)
                inside &= (owner[to] == owner[at]) if len(links) else False
                h = np.where(inside, mix(h * np.uint64(0x9DDFEA08EB382D69) + hashes[to]), h)
                any_link |= inside
        return (h >> np.uint64(32)).astype("<u4"), any_link

    at = np.flatnonzero(anchor)
    h, good = chains(at, np.flatnonzero(~anchor))
    ends = np.searchsorted(at, bounds)
    for d in range(len(texts)):
        a, b = ends[d], ends[d + 1]
        own = np.unique(h[a:b][good[a:b]])
        if not len(own) and bounds[d + 1] > bounds[d]:
            every = np.arange(bounds[d], bounds[d + 1])
            own = np.unique(chains(every, every)[0])
        out[d] = own
    return out


def coded(s: np.ndarray) -> str:
    return base64.b64encode(s.tobytes()).decode("ascii")


def decoded(fingerprint: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(fingerprint), dtype="<u4")


def likeness(a: np.ndarray, b: np.ndarray, least: float = 0.0) -> float:
    """Jaccard similarity of two sorted sets, or 0 where sizes or the sets' rests show that it is under ``least``.

    Two empty sets are alike (1).
    """
    if not len(a) and not len(b):
        return 1.0
    if min(len(a), len(b)) < least * max(len(a), len(b)):
        return 0.0
    if least > 0 and len(a) > 64:
        half = np.searchsorted(b, a[len(a) // 2])
        most = min(len(a) // 2, half) + min(len(a) - len(a) // 2, len(b) - half)
        if most < least * (len(a) + len(b) - most):
            return 0.0
    shared = len(np.intersect1d(a, b, assume_unique=True))
    return shared / (len(a) + len(b) - shared)


def _bucket(key: Column, bounds: list[int]) -> Column:
    """Number of bounds below the key, as a balanced tree of comparisons."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(key > bounds[mid], tree(mid + 1, hi)).otherwise(tree(lo, mid))

    return tree(0, len(bounds))


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of one bucket in descending order of id, then copies of the next bucket's head."""
    held: tuple[int | None, str] | None = None
    for batch in batches:
        ids, texts, edge = (batch.column(k).to_pylist() for k in range(3))
        for at in range(0, len(ids), 96):
            part = list(zip(ids[at : at + 96], (t or "" for t in texts[at : at + 96]), edge[at : at + 96], strict=True))
            own = [held] if held else []
            after: tuple[int | None, str] | None = None
            for i, t, e in part:
                if not e:
                    own.append((i, t))
                elif after is None:
                    after = (i, t)
            held = None
            line = own + ([after] if after else [])
            if after is None and own:
                held = own[-1]
            rows = list(zip(line, line[1:], strict=False))
            if rows:
                yield _rows(rows)
            if after is not None:
                for _ in batches:  # what follows are ties of the head
                    pass
                return


def _rows(pairs: list[tuple[tuple[int | None, str], tuple[int | None, str]]]) -> pa.RecordBatch:
    texts = [a[1] for a, _ in pairs]
    edited = [t[: len(t) - len(t) // 2] + b[1][: len(t) // 2] for t, (_, b) in zip(texts, pairs, strict=True)]
    made = spots([*texts, pairs[-1][1][1], *edited])
    n = len(pairs)
    plain, changed = made[: n + 1], made[n + 1 :]
    cols = [
        pa.array([a[0] for a, _ in pairs], pa.int64()),
        pa.array([len(t) for t in texts], pa.int64()),
        pa.array([hashlib.sha256(t.encode("utf-8")).hexdigest() for t in edited], pa.string()),
        pa.array([coded(s) for s in plain[:n]], pa.string()),
        pa.array([coded(s) for s in changed], pa.string()),
        pa.array([likeness(a, b) for a, b in zip(plain, changed, strict=False)], pa.float64()),
        pa.array([likeness(a, b) for a, b in zip(plain, plain[1:], strict=False)], pa.float64()),
    ]
    return pa.RecordBatch.from_arrays(cols, ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])


def against_next(docs: DataFrame, buckets: int | None = None) -> DataFrame:
    """Fingerprints of every whole text and of its edit with the next document, in descending order of id; one row per input row.

    Texts are shuffled once, into ranges of ids; of each range's head a copy goes to the range before.
    A null text is empty; null ids come last; repeated ids follow in order of their text's hash;
    the last document's next is the first, a lone one's itself. An empty table gives no rows.
    """
    spark = docs.sparkSession
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63)))
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", key.alias("_key"))
    cuts = docs.agg(F.percentile_approx("_key", [k / n for k in range(1, n)], 100 * n)).collect()[0][0] if n > 1 else []
    bounds = sorted(set(cuts or []))
    dealt = docs.withColumn("_to", F.lit(len(bounds)) - _bucket(F.col("_key"), bounds))  # bucket 0 has the largest ids
    heads = dict(dealt.groupBy("_to").agg(F.max("_key")).collect())
    order = sorted(heads)
    if not order:
        return spark.createDataFrame([], SCHEMA)
    before = {heads[b]: order[k - 1] for k, b in enumerate(order)}
    is_head = F.col("_key").isin(list(before))
    prior = F.element_at(F.create_map(*[F.lit(x) for pair in before.items() for x in pair]), F.col("_key"))
    to = F.when(is_head, F.array(F.struct(F.col("_to").alias("p"), F.lit(False).alias("e")), F.struct(prior.alias("p"), F.lit(True).alias("e")))).otherwise(F.array(F.struct(F.col("_to").alias("p"), F.lit(False).alias("e"))))
    rows = dealt.select("doc_id", "text", "_key", F.explode(to).alias("_x")).select("doc_id", "text", F.col("_x.e").alias("edge"), F.col("_x.p").alias("_p"), "_key")
    placed = rows.repartitionById(len(bounds) + 1, F.col("_p").cast("int")).sortWithinPartitions("_p", "edge", F.desc("_key"), F.xxhash64("text"))
    return placed.select("doc_id", "text", "edge").mapInArrow(_compare, SCHEMA)


def _bucket_links(least: float):
    """Spanning forest of each bucket's links; sets in order of size, so that each meets only those that its size allows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in grouped(batches, 3):
            ids, sets = group.column("set_id").to_pylist(), [np.asarray(x) for x in group.column("spots").to_pylist()]
            order = sorted(range(len(ids)), key=lambda k: (len(sets[k]), ids[k]))
            head = {k: k for k in order}
            a, b = [], []
            for at, j in enumerate(order):
                for k in reversed(order[:at]):
                    if len(sets[k]) < least * len(sets[j]):
                        break
                    if head[k] != head[j] and likeness(sets[k], sets[j], least) >= least:
                        a.append(ids[k])
                        b.append(ids[j])
                        old, new = head[j], head[k]
                        head = {x: new if h == old else h for x, h in head.items()}
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])

    return run


def _rare_first(sets: DataFrame) -> DataFrame:
    """Each set's spots in one order for all sets: those of fewest sets first, so that few sets meet under a set's first spots."""
    rows = sets.select("set_id", F.explode("spots").alias("spot"))
    held = rows.groupBy("spot").agg(F.count(F.lit(1)).alias("f"))
    return rows.join(held, "spot").groupBy("set_id").agg(F.sort_array(F.collect_list(F.struct("f", "spot"))).getField("spot").alias("spots"))


def alike(docs: DataFrame, least: float = 0.5, most: int = 256) -> DataFrame:
    """doc_id and class_id: documents whose fingerprints' similarity is ``least`` or more are tied, and ties make classes.

    Sets are dealt by size into ranges whose ends are ``1 / least`` apart, so a set can only be alike to one of its own
    or the next range. In a range, sets meet under the rarest spots of each: as many as two alike sets must
    share one of. Buckets over ``most`` are compared by blocks. Texts without a word are
    their own class. Equal fingerprints are compared once. One row per input row: repeated rows share a class, which has the least id in
    it (null ids count last); an empty table gives none; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                sets = [s.astype(np.int64) for s in spots([t or "" for t in part.column(1).to_pylist()])]
                ids = [xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None for s in sets]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.binary()), pa.array(sets, pa.list_(pa.int64()))], ["doc_id", "set_id", "spots"])

    made = stage(docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, set_id binary, spots array<long>"), "spots")
    sets = stage(made.where(F.col("set_id").isNotNull()).groupBy("set_id").agg(F.first("spots").alias("spots")), "sets")
    n = F.size("spots")
    size_range = F.floor(F.log(n.cast("double")) / F.log(F.lit(1 / least)) + 1e-9).cast("int")
    prefix = F.slice("spots", F.lit(1), n - F.ceil(n * least - 1e-9).cast("int") + 1)
    keys = _rare_first(sets).select("set_id", F.explode(prefix).alias("spot"), size_range.alias("r")).select("set_id", "spot", F.explode(F.array("r", F.col("r") + 1)).alias("r"))
    keys = keys.select("set_id", F.xxhash64("spot", "r").alias("key"))
    counts = keys.groupBy("key").agg(F.count(F.lit(1)).alias("m")).where("m > 1")
    parts = F.ceil(F.col("m") / most).cast("int")
    own = keys.join(counts, "key").withColumn("parts", parts).withColumn("own", F.pmod(F.xxhash64("set_id"), F.col("parts")).cast("int"))
    blocks = own.select("key", "own", "set_id", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"))
    blocks = blocks.select("key", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"), "set_id")
    met = blocks.join(sets, "set_id").select("key", "p", "q", "set_id", "spots").repartition("key", "p", "q").sortWithinPartitions("key", "p", "q")
    classes = components(met.mapInArrow(_bucket_links(least), "a binary, b binary"))
    named = made.select("doc_id", "set_id").join(classes.select(F.col("node").alias("set_id"), "comp"), "set_id", "left").withColumn("comp", F.coalesce("comp", "set_id"))
    heads = named.where(F.col("comp").isNotNull()).groupBy("comp").agg(F.min("doc_id").alias("class_id"))
    out = named.join(heads, "comp", "left")
    return out.select("doc_id", F.when(F.col("comp").isNull(), F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"))
