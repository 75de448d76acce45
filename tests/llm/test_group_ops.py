"""Packing, near duplicates, fingerprints, components and the pipeline, against brute force."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from stlake import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from stlake.llm import graph, packing, queries, setjoin, spotsigs

BYTE_BPE = _tokenizer_assets.path("byte_bpe_50k.json")
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingled(text):
    w = WORD.findall(text or "")
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute(rows, tau=0.8):
    """class id and links of each row by comparing all pairs."""
    sets = [shingled(t) for _, t in rows]
    parent, links = list(range(len(rows))), [0] * len(rows)

    def find(k):
        while parent[k] != k:
            k = parent[k]
        return k

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and sets[b] and len(sets[a] & sets[b]) >= tau * len(sets[a] | sets[b]) - 1e-9:
                links[a] += 1
                links[b] += 1
                parent[find(a)] = find(b)
    heads = defaultdict(list)
    for k, (i, _) in enumerate(rows):
        heads[find(k)].append(i)
    ids = {k: min((i for i in v if i is not None), default=None) for k, v in heads.items()}
    return Counter((i, ids[find(k)], links[k]) for k, (i, _) in enumerate(rows))


def family(seed, n, words=120, changes=2):
    rng = np.random.default_rng(seed)
    base = [f"w{seed}x{k}" for k in rng.integers(0, 900, words)]
    out = []
    for _ in range(n):
        w = list(base)
        for k in rng.integers(0, words, changes):
            w[k] = f"new{rng.integers(0, 10**9)}"
        out.append(" ".join(w))
    return out


@pytest.mark.parametrize("options", [{}, {"most": 4, "block": 3}])
def test_near_classes_equal_brute_force(docs_of, options):
    shared = " ".join(f"passage{k}" for k in range(60))
    texts = [*family(1, 14), *family(2, 5, 40, 1), *family(3, 6, 300, 9), *["copy of the very same words again"] * 7]
    texts += [f"{shared} " + " ".join(f"own{d}x{k}" for k in range(200)) for d in range(25)]
    texts += ["two words", "two words", "other words", "", " \n", None, "word " * 20_000, "word " * 20_000]
    rows = [(k, t) for k, t in enumerate(texts)] + [(3, texts[3]), (None, texts[0]), (None, "lonely text without any id at all")]
    got = Counter(map(tuple, setjoin.near_classes(docs_of(rows), **options).collect()))
    assert got == brute(rows)


def test_recall_on_the_documents(spark):
    """Linked pairs of 1,000 given documents by brute force; every row's class and links are those of all pairs."""
    rows = [tuple(r) for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").collect()]
    got = Counter(map(tuple, setjoin.near_classes(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).collect()))
    want = brute(rows)
    found, linked = (sum(n * c for (_, _, n), c in x.items()) for x in (got & want, want))
    assert linked > 100 and found >= 0.9 * linked
    assert got == want


def test_many_rows_under_one_id(docs_of):
    """Ids that say nothing: texts are found by their own hash, and equal ones are merged before they are joined."""
    rows = [(i, t) for i in (7, None) for t in [*family(11, 40, 60, 2), *family(12, 40, 60, 1), *["one text many times over and over"] * 50]]
    assert Counter(map(tuple, setjoin.near_classes(docs_of(rows), most=16, block=9).collect())) == brute(rows)


def test_large_components_meet_by_size_only(docs_of):
    """A chain of growing texts: one component over many ranges of sizes, in blocks."""
    w = [f"w{k}" for k in range(700)]
    rows = [(k, " ".join(w[: 20 + k * 4])) for k in range(160)]
    assert Counter(map(tuple, setjoin.near_classes(docs_of(rows), block=10).collect())) == brute(rows)


def test_near_copies_in_great_number_are_not_split(docs_of, monkeypatch):
    split, deeper = [], setjoin._deeper
    monkeypatch.setattr(setjoin, "_deeper", lambda hot, *rest: split.append(hot.count()) or deeper(hot, *rest))
    rows = list(enumerate(family(3, 90, changes=1) + family(4, 5)))
    assert Counter(map(tuple, setjoin.near_classes(docs_of(rows), most=16, block=9).collect())) == brute(rows)
    assert sum(split) == 0


def joined_by_key(spark, run):
    """Result of ``run``, and the rows that its equi joins by a bucket's ``key`` made, by Spark's own figures."""
    store = spark._jsparkSession.sharedState().statusStore()
    before = store.executionsCount()
    out = run()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    made, ids = 0, store.executionsList()
    for k in range(before, ids.size()):
        at = ids.apply(k).executionId()
        values, nodes = store.executionMetrics(at), store.planGraph(at).allNodes()
        for node in (nodes.apply(i) for i in range(nodes.size())):
            if re.search(r"Join \[key#\d+L?\], \[key#\d+L?\]", node.desc()):
                for m in (node.metrics().apply(i) for i in range(node.metrics().size())):
                    if m.name() == "number of output rows" and values.contains(m.accumulatorId()):
                        made += int(values.apply(m.accumulatorId()).replace(",", ""))
    return out, made


def test_pivots_do_not_multiply_a_buckets_rows(spark, docs_of):
    """A hot bucket's rows are joined once to its pivots and once to the best of them, whatever the number of pivots."""
    rows = list(enumerate(family(3, 90, changes=1)))
    docs = setjoin._keyed(docs_of(rows))
    sig = setjoin._signatures(docs, setjoin.word_sets, 21, 0.8)
    reps = setjoin.stage(sig.select("set_id", "doc_id", "k1", "k2", "n", "picks"), "sets")
    hot = setjoin._counted(reps.selectExpr("explode(array_distinct(picks)) as key", "set_id")).where("m > 16")
    hot = setjoin.stage(hot, "hot")
    (_, ended, _), made = joined_by_key(spark, lambda: setjoin._settled(hot, reps, 16, 0.42))
    assert 0 < made <= 2 * hot.count() and ended.where("p < 0").count() == ended.count()


def test_one_of_each_of_odd_tables(docs_of):
    assert setjoin.one_of_each(docs_of([]).limit(0)).count() == 0
    rows = [(None, "a few words of one text"), (None, "a few words of one text"), (None, None), (3, None), (3, "a few words of one text")]
    kept = setjoin.one_of_each(docs_of(rows))
    assert kept.columns == docs_of(rows).columns and Counter((r["doc_id"], r["text"]) for r in kept.collect()) == Counter([(3, "a few words of one text"), (3, None), (None, None)])


def test_near_classes_of_nothing(docs_of):
    assert setjoin.near_classes(docs_of([]).limit(0)).count() == 0


def test_runs_reach_the_recall():
    runs = setjoin.runs_for(0.9999, 3)
    assert setjoin.runs_for(0.9999, 1) < runs and setjoin.recognised(runs, 0.8, 0.42) * (1 - (1 - setjoin.survival(3)) ** runs) >= 0.9999
    rng = np.random.default_rng(4)
    from stlake.llm.kernels import seeded

    missed = 0
    for _ in range(200):
        common = rng.integers(0, 2**63, 89, dtype=np.uint64)
        a, b = (np.unique(np.concatenate([common, rng.integers(0, 2**63, 11, dtype=np.uint64)])) for _ in range(2))
        missed += not np.intersect1d(setjoin.picks(a, seeded(20, 101), 0.8), setjoin.picks(b, seeded(20, 101), 0.8)).size
    assert missed == 0


def test_one_of_each_keeps_rows_as_they_came(docs_of):
    rows = [(k, t) for k, t in enumerate(family(5, 4, 120, 1))] + [(9, "a text of its own with enough words"), (9, "a text of its own with enough words"), (8, None)]
    df = docs_of(rows)
    kept = setjoin.one_of_each(df)
    assert kept.columns == df.columns and Counter(r["doc_id"] for r in kept.collect()) == Counter([0, 9, 8])


def test_components(spark):
    edges = [(k, k + 1) for k in range(1, 60)] + [(100, k) for k in range(101, 140)] + [(7, 7), (500, 500), (None, 3)]
    got = {r["node"]: r["comp"] for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{k: 1 for k in range(1, 61)}, **{k: 100 for k in range(100, 140)}, 500: 500}
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_components_with_hubs(spark):
    """Stars of more edges than a hub's bound, at their least, a middle and their greatest node, tied by single edges."""
    edges = [(0, k) for k in range(10, 3010)] + [(5000, k) for k in range(4000, 6500) if k != 5000] + [(20_000, k) for k in range(10_000, 13_000)] + [(3009, 4000), (30_000, 30_001)]
    got = {r["node"]: r["comp"] for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    one = {0, *range(10, 3010), *range(4000, 6500)}
    assert got == {**{k: 0 for k in one}, **{k: 10_000 for k in (20_000, *range(10_000, 13_000))}, 30_000: 30_000, 30_001: 30_000}


def check_packing(rows, docs):
    tok = Tokenizer.from_file(BYTE_BPE)
    want = []
    for i, text in docs:
        ids = np.array([*tok.encode(text or "", add_special_tokens=False).ids, 0], dtype="<u4")
        n = len(ids)
        cuts = [0, n] if n <= 2048 else [0, *range(n % 2048 or 2048, n + 1, 2048)]
        want += [(i, k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False))]
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == Counter(want)
    fill = defaultdict(list)
    for r in rows:
        fill[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in fill.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    return len(fill)


def test_packing_of_a_table(spark, sf_dir):
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    rows = queries.op2_best_fit_packing(spark, sf_dir).collect()
    n = check_packing(rows, docs)
    assert n <= -(-sum(r["length"] for r in rows) // 2048) + 2


def test_packing_of_odd_rows(docs_of):
    rows = [(1, None), (2, ""), (3, "word " * 9000), (4, "same"), (4, "same"), (None, "no id"), (5, "a" * 5000), (6, "<|endoftext|> x")]
    check_packing(packing.packed(docs_of(rows), BYTE_BPE).collect(), rows)
    assert packing.packed(docs_of([]).limit(0), BYTE_BPE).count() == 0


def test_groups_are_packed_apart(spark):
    rng = np.random.default_rng(1)
    made = spark.createDataFrame([(k, 0, 0, int(n), k) for k, n in enumerate(rng.integers(1, 2049, 3000))], packing.PIECES)
    got = packing.pack(made, group_rows=500).toPandas()
    assert got.groupby("sequence_id").length.sum().max() <= 2048 and len(got) == 3000
    assert got.sequence_id.nunique() <= 1.08 * got.length.sum() / 2048


def test_repeated_rows_are_spread_over_groups(spark):
    made = spark.createDataFrame([(7, 0, 0, 700, 5)] * 2000, packing.PIECES)
    got = packing.pack(made, group_rows=100).toPandas()
    assert (got.sequence_id // (1 << 32)).value_counts().max() < 200 and got.groupby("sequence_id").length.sum().max() <= 2048


def hard(seed, n=400):
    """Lengths of two to four a bin, for which best-fit decreasing wastes much."""
    return sorted(map(int, np.random.default_rng(seed).integers(400, 1100, n)))


def test_packing_of_hard_lengths_beats_best_fit(spark):
    lengths = hard(0, 1500)
    made = spark.createDataFrame([(k, 0, 0, n, k) for k, n in enumerate(lengths)], packing.PIECES)
    got = packing.pack(made, group_rows=1500).toPandas()
    first = len(packing.best_fit(range(1499, -1, -1), lengths, 2048))
    assert got.generations.min() > 0 and got.bins_saved.unique().tolist() == [first - got.sequence_id.nunique()]
    assert got.sequence_id.nunique() <= first - 10 and got.groupby("sequence_id").length.sum().max() <= 2048


def test_crossover_and_migration_lower_the_count():
    """Sums over several hard sets: with crossover fewer bins than without, with the neighbours' elites fewer than alone."""

    def islands(lengths, migrate, crossing=True):
        best = [[], [], []]
        for k in range(3):
            guests = [[*([best[i]] if k else []), *([best[i - 1]] if k and migrate else [])] for i in range(3)]
            best = [packing.evolve(lengths, 2048, 1000 * k + i, guests[i], crossing=crossing)[0] for i in range(3)]
        return [len(b) for b in best]

    sets = [hard(seed) for seed in range(1, 9)]
    both, alone, uncrossed = (sum(sum(islands(s, *how)) for s in sets) for how in ((True,), (False,), (True, False)))
    assert both < alone and both < uncrossed


def test_crossover_keeps_every_item_once():
    import random

    rng = random.Random(3)
    lengths = [rng.randint(50, 1500) for _ in range(200)]
    a, b = (packing.best_fit(rng.sample(range(200), 200), lengths, 2048) for _ in range(2))
    child = packing.mutate(packing.cross(a, b, lengths, 2048, rng), lengths, 2048, rng)
    assert sorted(i for _, x in child for i in x) == list(range(200))
    assert all(sum(lengths[i] for i in x) == filled <= 2048 for filled, x in child)


def brute_next(rows):
    order = sorted(rows, key=lambda r: (-(2**63) if r[0] is None else r[0]), reverse=True)
    out = {}
    for (i, t), (_, u) in zip(order, [*order[1:], order[0]], strict=True):
        t, u = t or "", u or ""
        edited = t[: len(t) - len(t) // 2] + u[: len(t) // 2]
        sets = [spotsigs.spots([x])[0] for x in (t, edited, u)]
        j = lambda a, b: len(set(a.tolist()) & set(b.tolist())) / len(set(a.tolist()) | set(b.tolist())) if len(a) or len(b) else 1.0
        out[i] = (len(t), hashlib.sha256(edited.encode()).hexdigest(), spotsigs.coded(sets[0]), spotsigs.coded(sets[1]), j(sets[0], sets[1]), j(sets[0], sets[2]))
    return out


@pytest.mark.parametrize("buckets", [1, 4, 9])
def test_fingerprints_against_next(spark, sf_dir, buckets):
    df = spark.read.parquet(f"{sf_dir}/documents.parquet")
    want = brute_next([(r["doc_id"], r["text"]) for r in df.collect()])
    got = {r["doc_id"]: tuple(r)[1:] for r in spotsigs.against_next(df, buckets).collect()}
    assert got == want


def test_fingerprints_of_odd_rows(docs_of):
    rows = [(1, None), (2, ""), (3, " \n"), (4, "#$%"), (5, "the cat sat on a mat " * 3000), (7, "sème text"), (None, "no id")]
    got = {r["doc_id"]: tuple(r)[1:] for r in spotsigs.against_next(docs_of(rows), 3).collect()}
    assert got == brute_next(rows)
    assert spotsigs.against_next(docs_of([(1, "alone and single")]), 3).count() == 1
    assert spotsigs.against_next(docs_of([]).limit(0), 3).count() == 0
    tied = [(1, "first text"), (1, "first text"), (1, "second text"), (0, "last one")]
    assert len(spotsigs.against_next(docs_of(tied), 3).collect()) == 4


def spots_by_hand(text):
    """Chains of an anchor and the next three other words, by a plain loop over the words."""
    words = [w.lower() if w.isascii() else "".join(c.lower() if c.isascii() else c for c in w) for w in re.split(r"[\x00-\x7f](?<![0-9A-Za-z])(?<![\x00-\x08\x0e-\x1f\x7f])", text) if w]
    anchors, out = set(spotsigs.ANCHORS), set()
    for k, w in enumerate(words):
        chain = [x for x in words[k + 1 :] if x not in anchors][: spotsigs.CHAIN]
        if w in anchors and chain:
            out.add((w, *chain))
    if not out:
        out = {tuple(words[k : k + 1 + spotsigs.CHAIN]) for k in range(len(words))}
    return out


def test_spots_equal_those_by_hand(spark, sf_dir):
    """Fingerprints are equal where the chains are, and their likeness is that of the chains."""
    texts = [r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").orderBy("doc_id").collect()] + ["the cat", "of the", "plain words", "", "The  CAT, of: Rome - the end"]
    made, hand = spotsigs.spots(texts), [spots_by_hand(t) for t in texts]
    assert [len(m) for m in made] == [len(h) for h in hand]
    pairs = [(a, b) for a in range(len(texts)) for b in (a + 1, a + 7) if b < len(texts)]
    for a, b in pairs:
        if hand[a] and hand[b]:
            assert spotsigs.likeness(made[a], made[b]) == pytest.approx(len(hand[a] & hand[b]) / len(hand[a] | hand[b]))


def test_spot_classes_of_a_table(spark, sf_dir):
    """All pairs of the table's texts, by hand-made chains."""
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").orderBy("doc_id").collect()]
    hand, head = [spots_by_hand(t) for _, t in rows], list(range(len(rows)))
    for b in range(len(rows)):
        for a in range(b):
            if hand[a] and head[a] != head[b] and len(hand[a] & hand[b]) >= 0.8 * len(hand[a] | hand[b]):
                low, high = sorted((head[a], head[b]))
                head = [low if h == high else h for h in head]
    got = {r["doc_id"]: r["class_id"] for r in queries.spot_classes(spark, sf_dir).collect()}
    assert got == {i: rows[h][0] for (i, _), h in zip(rows, head, strict=True)}


def test_alike_of_odd_rows(docs_of):
    assert spotsigs.alike(docs_of([]).limit(0)).count() == 0
    rows = [(1, "the cat of rome is here"), (1, "the cat of rome is here"), (2, "the cat of rome is here"), (None, "the cat of rome is here"), (3, None), (4, None)]
    assert Counter(map(tuple, spotsigs.alike(docs_of(rows)).collect())) == Counter({(1, 1): 2, (2, 1): 1, (None, 1): 1, (3, 3): 1, (4, 4): 1})


@pytest.mark.parametrize("most", [256, 3])
def test_alike_equals_brute_force(docs_of, most):
    rng = np.random.default_rng(2)
    texts = [f"the {a} of {b} and {c}" for a, b, c in zip(*(family(k, 3, 30, 3) for k in (1, 2, 3)), strict=True)]
    for k in range(12):
        w = [f"w{x}" if x % 3 else "the" for x in rng.integers(0, 300, 60)]
        texts += [" ".join(w), " ".join([*w[: 60 - k], *[f"z{k}"] * k])]
    texts += ["", None, "one", "one", "the the the"]
    rows = list(enumerate(texts))
    sets = [set(x.tolist()) for x in spotsigs.spots([t or "" for t in texts])]
    parent = list(range(len(rows)))

    def find(k):
        while parent[k] != k:
            k = parent[k]
        return k

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and sets[b] and len(sets[a] & sets[b]) >= 0.5 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    got = {r["doc_id"]: r["class_id"] for r in spotsigs.alike(docs_of(rows), 0.5, most).collect()}
    assert got == {k: find(k) for k in range(len(rows))}


def test_sets_meet_under_rare_spots(spark, docs_of):
    """Texts that share most spots with all others, but few beyond that: only those alike to another one meet it."""
    common = " ".join(f"the c{k}x c{k}y c{k}z" for k in range(30))
    rows = [(d, f"{common} " + " ".join(f"the own{d}x{k} y{k} z{k}" for k in range(20))) for d in range(60)]
    rows += [(100 + d, rows[d][1] + " the last one here") for d in range(5)]
    got, made = joined_by_key(spark, lambda: dict(map(tuple, spotsigs.alike(docs_of(rows), 0.8).collect())))
    assert got == {**{d: d for d in range(60)}, **{100 + d: d for d in range(5)}}
    assert 0 < made <= 10 * 2 * 12


def test_pruned_likeness():
    a, b = np.arange(100, dtype="<u4"), np.arange(10, 110, dtype="<u4")
    assert spotsigs.likeness(a, b) == pytest.approx(90 / 110) == spotsigs.likeness(a, b, 0.7)
    assert spotsigs.likeness(a, b, 0.95) == 0 and spotsigs.likeness(a, a[:10], 0.5) == 0 and spotsigs.likeness(a[:0], a[:0]) == 1


def test_pipeline(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "quality_rules", "near_duplicates", "best_fit_packing"]
    kept = docs
    for _, step in corpus_pipeline.STAGES[:-1]:
        kept = step(spark, kept, sf_dir)
        assert kept.columns == docs.columns
    ids = {r["doc_id"] for r in kept.collect()}
    assert 100 < len(ids) < docs.count()
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, sf_dir).collect()} == ids


def test_pipeline_of_odd_and_empty_tables(spark, docs_of, odd, tmp_path):
    """The whole run, with clashing columns, null and shared ids: good texts come through once each, the rest goes."""
    rng = np.random.default_rng(9)
    stem = [f"word{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(200)]
    good = [" ".join(["the", "and", "of", *rng.choice(stem, 60)]) + "." for _ in range(6)]
    rows = [(20, good[0]), (21, good[0] + " more"), (None, good[1]), (30, good[2]), (30, good[3]), (31, good[4]), (31, good[4])]
    odd.unionByName(docs_of(rows)).write.parquet(str(tmp_path / "documents.parquet"))
    got = corpus_pipeline.run(spark, str(tmp_path)).toPandas()
    assert Counter(-1 if np.isnan(i) else int(i) for i in got.doc_id) == Counter({20: 1, -1: 1, 30: 2, 31: 1})
    odd.limit(0).write.parquet(str(tmp_path / "none" / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path / "none")).count() == 0


def test_one_row_of_each_class_stays_under_shared_and_null_ids(docs_of):
    long = " ".join(f"w{k}" for k in range(60))
    other = " ".join(f"v{k}" for k in range(60))
    third = " ".join(f"u{k}" for k in range(60))
    near = [(None, long), (None, long + " a"), (None, other), (4, third), (4, third + " b"), (4, other + " c"), (5, "lone words of one more text"), (5, other)]
    kept = [(r["doc_id"], r["text"]) for r in setjoin.one_of_each(docs_of(near)).collect()]
    starts = sorted(t[:2] for _, t in kept)
    assert starts == ["lo", "u0", "v0", "w0"] and {i for i, t in kept if t[0] in "uv"} == {4}
