"""Learned operators: held-out accuracy, defined results of odd rows, and their parts."""

import zlib

import numpy as np
import pytest

from stlake.llm import langid, quality, queries, toxicity
from stlake.llm.common import hash_sample

SF = "/root/testdata/sf0.01"


def joined(spark, df, label):
    labels = spark.read.parquet(f"{SF}/labels.parquet").select("doc_id", label)
    return df.join(labels, "doc_id").toPandas()


def test_quality_held_out(spark):
    got = joined(spark, queries.op1_quality_ranker(spark, SF), "quality")
    held = got[got.held_out]
    assert (held.predicted == held.quality).mean() > 0.95
    assert got.score.between(0, 1).all() and (got.predicted == (got.score >= 0.3)).all()


def test_ranker_learns_an_order():
    rng = np.random.default_rng(0)
    x = rng.standard_normal((400, len(quality.FEATURES)))
    y = (x[:, 0] > 0.8).astype(int)
    r = quality.learn(x, y)
    assert ((r.score(x) >= 0.3) == y).mean() > 0.95


def test_ranker_learns_from_every_labelled_row(spark, docs_of, labels_of, monkeypatch):
    seen, raw = [], quality.fit
    monkeypatch.setattr(quality, "fit", lambda total, cut: seen.append(total(lambda x, y, n: np.array([n.sum(), n @ y]))) or raw(total, cut))
    n = 11_000  # more than the 8,000 that were learned from before
    rows = quality.score(docs_of([(i, f"some words {i} " + "# | " * (i % 3)) for i in range(n)]), labels_of([(i, int(i % 3 == 0), 0) for i in range(n)]))
    held = [zlib.crc32(str(i).encode()) % 5 == 0 for i in range(n)]
    assert seen[0].tolist() == [held.count(False), sum(i % 3 == 0 and not held[i] for i in range(n))]
    assert all(r["predicted"] == (r["doc_id"] % 3 == 0) for r in rows.collect())


def test_quality_of_odd_rows(odd, labels_of):
    rows = quality.score(odd, labels_of([])).collect()
    assert len(rows) == 9 and all(r["score"] == 0.5 for r in rows)
    assert quality.score(odd.limit(0), labels_of([(1, 1, 0)])).count() == 0


def test_toxicity_held_out(spark):
    got = joined(spark, queries.op7_toxicity(spark, SF), "toxic")
    held = got[got.held_out]
    assert held[held.toxic == 0].predicted.mean() < 0.05 and held[held.toxic == 1].predicted.mean() > 0.6


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, old = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(old[j] + 1, row[-1] + 1, old[j - 1] + (x != y)))
    return row[-1]


@pytest.mark.parametrize("word", ["idiot", "idoit", "idiots", "idot", "xidiot", "stupid", "stupd", "stu", "disgustng", "disgstng", "plain", "idiocy"])
def test_automaton_equals_edit_distance(word):
    terms = {"idiot": False, "stupid": False, "disgusting": False, "scum": False}
    limit = {"idiot": 1, "stupid": 1, "disgusting": 2, "scum": 0}
    near = min(((distance(word, t), t) for t in terms if distance(word, t) <= limit[t]), default=None)
    got = toxicity.Lexicon(terms).find(word)
    assert got == (None if near is None else (near[1], near[0]))


def test_stems_take_any_ending():
    lexicon = toxicity.Lexicon({"veju": True})
    assert lexicon.find("vejuaire") == ("veju", 0) and lexicon.find("vej") is None and lexicon.find("juveju") is None


def test_quotation_is_told_from_abuse():
    d = toxicity.Detector({"idiot": False, "moron": False})
    assert d.score(["you idiot and moron"])[0] > 0.7 > d.score(['he said "idiot" and wrote "moron" there'])[0]
    assert d.score(["you idiiot"])[0] > 0.3 > d.score(["a fine day", None, ""])[0]
    assert [s[4] for s in d.spans('the word "idiot"')] == [True]


def test_toxicity_of_odd_rows(odd, labels_of):
    rows = toxicity.score(odd, labels_of([])).collect()
    assert len(rows) == 9 and not any(r["predicted"] for r in rows)


def test_language_held_out(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang")
    got = queries.op9_language_id(spark, SF).join(docs, "doc_id").toPandas()
    held = got[got.held_out]
    assert (held.lang_pred == held.lang).mean() > 0.97 and got.score.between(0, 1).all()


def test_tables_equal_the_convolution():
    net = langid.Network(["a", "b"])
    data, _, _ = langid.windows(["some text with äöü and more"])
    e = net.embed[data]
    pooled = []
    for w, k, b in zip(langid.WIDTHS, net.kernel, net.bias, strict=True):
        c = np.concatenate([e[:, j : langid.WINDOW - w + 1 + j] for j in range(w)], axis=2)
        pooled.append((c @ k + b).max(1))
    s = np.maximum(np.concatenate(pooled, 1), 0) @ net.out + net.out_bias
    p = np.exp(s) / np.exp(s).sum(1, keepdims=True)
    assert np.allclose(net.classify(data), p, atol=1e-5)


def test_language_of_odd_rows(odd):
    got = {r["doc_id"]: r for r in langid.predict(odd).collect()}
    assert all(got[k]["lang_pred"] == "und" and got[k]["score"] == 0 for k in (1, 2, 3, 4))
    assert got[5]["lang_pred"] == "en"
    kept = langid.accepted(odd)
    assert kept.columns == odd.columns and {r["doc_id"] for r in kept.collect()} == {5, 6, 7, None}
    assert langid.predict(odd.limit(0)).count() == 0


def test_numbers_are_no_letters(docs_of):
    got = {r["doc_id"]: r["lang_pred"] for r in langid.predict(docs_of([(1, "½ 12 ² ①"), (2, "_ _"), (3, "ß"), *((k, "plain words of a text") for k in range(10, 30))])).collect()}
    assert got[1] == got[2] == "und" and got[3] == "en"


def test_samples_are_full_whatever_the_ids(spark):
    """Few ids over many rows, one row in most of the table, or all rows alike: as many different rows as asked for, or all."""
    from pyspark.sql import functions as F

    two = spark.range(100_000).select((F.col("id") % 2).alias("doc_id"), F.col("id").cast("string").alias("text"))
    assert hash_sample(two, 4000, ("doc_id", "text")).count() == 4000 and hash_sample(two, 4000).count() == 2
    hot = spark.range(100_000).select(F.when(F.col("id") < 70_000, 7).otherwise(F.col("id")).alias("doc_id"))
    assert hash_sample(hot, 4000).count() == hash_sample(hot, 4000).distinct().count() == 4000
    assert hash_sample(hot.limit(0), 5).count() == 0 and hash_sample(spark.range(30).toDF("doc_id"), 50).count() == 30
    a, b = (hash_sample(spark.range(50_000, numPartitions=k).toDF("doc_id"), 100) for k in (2, 9))
    assert {r[0] for r in a.collect()} == {r[0] for r in b.collect()}


def test_language_is_learned_from_whole_texts(spark):
    """What tells the languages apart begins after 5,000 characters, under two ids."""
    rng = np.random.default_rng(2)
    rows = []
    for k in range(400):
        lang = ("xx", "yy")[k % 2]
        rows.append((k % 2, "0123 " * 1000 + " ".join("".join(rng.choice(list("abcd" if lang == "xx" else "wxyz"), 5)) for _ in range(2000)), lang))
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = langid.predict(docs, modulus=1_000_003).toPandas()
    assert (got.lang_pred == got.doc_id.map({0: "xx", 1: "yy"})).all()


def test_windows_cover_every_place():
    text = "".join(chr(97 + k % 26) for k in range(1000))
    data, owner, size = langid.windows([text, "", "ab", text[: langid.WINDOW], text[: langid.WINDOW + 1]])
    assert np.bincount(owner, size, 5).tolist() == [1000, 0, 2, 256, 257] and owner.tolist() == [0, 0, 0, 0, 2, 3, 4, 4]
    seen = {bytes(w[k : k + 4]).decode() for w in data[:4] for k in range(253)}
    assert {text[k : k + 4] for k in range(997)} <= seen


def test_language_scores_of_a_table_by_hand(spark):
    """Scores of 50 texts from the convolutions themselves, window by window."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    net, texts = langid.trained(docs), [r["text"] for r in docs.orderBy("doc_id").limit(50).collect()]
    for text, name, score in zip(texts, *net.predict(texts), strict=True):
        raw, total = text.encode(), np.zeros(len(net.langs))
        for at in range(0, max(1, len(raw) - 3), 253):
            e = net.embed[np.frombuffer(raw[at : at + 256].ljust(256, b"\0"), dtype=np.uint8)]
            z = np.concatenate([max_over(e, w, k) + b for w, k, b in zip(langid.WIDTHS, net.kernel, net.bias, strict=True)])
            s = np.maximum(z, 0) @ net.out + net.out_bias
            new = min(len(raw) - at, 253) if at + 256 < len(raw) else len(raw) - at
            total += new * np.exp(s - s.max()) / np.exp(s - s.max()).sum()
        total /= total.sum()
        assert net.langs[int(total.argmax())] == name and abs(total.max() - score) < 1e-4


def max_over(e, width, kernel):
    return np.array([e[k : k + width].reshape(-1) @ kernel for k in range(len(e) - width + 1)]).max(0)


def test_quality_scores_of_a_table_by_hand(spark):
    """The query's scores from its own learned weights, text by text."""
    docs, labels = (spark.read.parquet(f"{SF}/{n}.parquet") for n in ("documents", "labels"))
    got = {r["doc_id"]: r for r in quality.score(docs, labels).collect()}
    ids = {r["doc_id"]: r for r in docs.orderBy("doc_id").limit(50).collect()}
    zs, ps = [], []
    for i in ids:
        zs.append(got[i]["strength"])
        ps.append(np.log(got[i]["score"] / (1 - got[i]["score"])))
    # one increasing line through the decision's odds maps strength to score
    slope, offset = np.polyfit(zs, ps, 1)
    assert slope > 0 and np.allclose(slope * np.array(zs) + offset, ps, atol=1e-6)
    marked = {r["doc_id"]: r["quality"] for r in labels.collect()}
    good, bad = ([got[i]["strength"] for i, q in marked.items() if q == k and i in got and got[i]["held_out"]] for k in (1, 0))
    assert np.mean([g > b for g in good for b in bad]) > 0.97  # pairs of the held-out fold in the right order


def test_toxicity_hits_of_a_table_by_hand(spark):
    """Hits of 50 toxic and 50 other texts from edit distances to every term, without any automaton."""
    docs, labels = (spark.read.parquet(f"{SF}/{n}.parquet") for n in ("documents", "labels"))
    d = toxicity.trained(docs, labels, 4000, 3, 1)
    rows = docs.join(labels, "doc_id").orderBy("toxic", "doc_id").select("text", "toxic").collect()
    picked = [r["text"] or "" for r in rows[:50] + rows[-50:]]
    limit, memo = d.lexicon._limit, {}

    def near(w):
        if w not in memo:
            best = None
            for t, stem in d.terms.items():
                k = limit(t)
                for end in range(max(1, len(t) - k), min(len(w), len(t) + k) + 1) if stem else [len(w)]:
                    if abs(end - len(t)) <= k and (e := distance(w[:end], t)) <= k and (best is None or e < best):
                        best = e
            memo[w] = None if w in d.innocent else best
        return memo[w]

    for text in picked:
        words = [w for w, _, _ in toxicity.tokens(text)]
        assert [(e) for _, _, _, e, _ in d.spans(text)] == [near(w) for w in words if near(w) is not None]


def test_toxicity_of_nothing(odd, labels_of):
    assert toxicity.score(odd.limit(0), labels_of([(1, 1, 1), (6, 0, 0)])).count() == 0


def test_innocent_neighbours_switch_no_term_off():
    clean = [f"a {w} day number {k} of many" for w in ("sorrib", "horrix", "torrib") for k in range(40)]
    abuse = [f"you are a horrib person number {k} indeed" for k in range(40)] + [f"you {w} thing number {k}" for k in range(20) for w in ("horib", "horrrib")]
    d = toxicity.Detector({"horrib": False})
    d.fit(clean + abuse, np.array([0] * len(clean) + [1] * len(abuse)))
    assert d.score(["you horib thing"])[0] > d.score(["a torrib day"])[0]
    assert d.spans("you horib thing") and d.spans("you hoorrib thing") and not d.spans("a torrib day")


def test_a_word_is_judged_by_its_rate():
    texts = ["you idiiot"] * 30 + ["you idiot"] * 30 + ["idiiot once", "idot once"] + [f"fine day {k}" for k in range(100)]
    d = toxicity.Detector({"idiot": False})
    d.fit(texts, np.array([1] * 60 + [0] * 102))
    assert [s[3] for s in d.spans("you idiiot")] == [1] and d.score(["you idiiot"])[0] > d.score(["fine day"])[0]
    assert d.spans("you idot") == []


def test_only_near_copies_leave_the_mining():
    rng = np.random.default_rng(3)
    word = lambda: "w" + str(rng.integers(1 << 40))
    passage = " ".join(word() for _ in range(40))
    sharing = [f"{passage} " + " ".join(word() for _ in range(60)) for _ in range(20)]
    assert toxicity.unlike(sharing) == list(range(20))
    assert toxicity.unlike([*sharing, sharing[3] + " end", sharing[5]]) == list(range(20))


def test_a_lexicon_has_no_most_terms():
    rng = np.random.default_rng(4)
    bad = ["".join(rng.choice(list("abcdefghijklmnop"), 9)) for _ in range(450)]
    abuse = [f"{w} thing {j}" for w in bad for j in range(8)]
    terms = toxicity.mine(abuse + [f"fine thing {k}" for k in range(20_000)], np.array([1] * len(abuse) + [0] * 20_000))
    assert all(w in terms or any(stem and w.startswith(t) for t, stem in terms.items()) for w in bad)
