import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa

from motif_engine.llm import quality, toxicity

CONTENT_SLICE = slice(quality.CONTENT, None)

SHAPE = "doc_id long, text string, source string, lang string, n_chars long, score string"


def _docs(n=240):
    rng, rows, labels = random.Random(2), [], []
    for i in range(n):
        plain = [rng.choice("the of river stone walks under light and green".split()) for _ in range(60)]
        bad, toxic = i % 4 == 1, i % 5 == 2
        if toxic:
            plain[7] = plain[30] = "scoundrel"
        text = " ".join(w.upper() + "!!" if bad else w for w in plain)
        rows.append((i, text, f"s{i % 3}", "en", len(text), "x"))
        labels.append((i, int(not bad), int(toxic)))
    return rows, labels


def test_both_classifiers_on_held_out_rows_and_odd_input(spark):
    rows, labels = _docs()
    odd = [(None, None, None, None, None, None), (900, "", None, "en", 0, "x"), (900, "", None, "en", 0, "x"), (901, "stone " * 50_000, "s1", "en", 1, "x")]
    docs = spark.createDataFrame(rows + odd, SHAPE)
    known = spark.createDataFrame([x for x in labels if x[0] < 160], "doc_id long, quality int, toxic int")
    model = quality.fit(docs, known)
    kept = {r.doc_id: r.kept for r in quality.score(docs, model).collect()}
    assert all(kept[i] == bool(q) for i, q, _ in labels if i >= 160)
    assert quality.keep(docs, model).columns == docs.columns
    ordinal = toxicity.fit(docs, known)
    found = toxicity.score(docs, ordinal).collect()
    assert len(found) == len(rows) + len(odd)
    assert {r.doc_id for r in found if r.toxic} == {i for i, _, t in labels if t}
    assert toxicity.keep(docs, ordinal).count() == len(found) - sum(t for _, _, t in labels)


def test_toxic_rows_with_one_insult_or_an_unseen_form_are_caught(spark):
    rng, rows, labels = random.Random(5), [], []
    plain = "the of river stone walks under light and green".split()
    insults = [w + "x" for w in "scound villai wretch rascal knavex".split()]
    ends = "abcdefghijklmnopqrstuvwxyz"
    for i in range(900):
        text, toxic = [rng.choice(plain) for _ in range(40)], i % 8 == 3
        if toxic:  # one form of a stem, which hardly comes twice
            text[9] = rng.choice(insults) + rng.choice(ends) + rng.choice(ends) + rng.choice(ends)
        rows.append((i, " ".join(text), "s", "en", 1, "x"))
        labels.append((i, 1, int(toxic)))
    docs = spark.createDataFrame(rows, SHAPE)
    ordinal = toxicity.fit(docs, spark.createDataFrame(labels[:600], "doc_id long, quality int, toxic int"))
    assert {r.doc_id for r in toxicity.score(docs, ordinal).where("toxic").collect()} == {i for i, _, t in labels if t}
    assert toxicity.keep(docs, ordinal).where("doc_id % 8 = 3").count() == 0


def test_content_features_against_plain_counts():
    texts = ["The stone, the stone the river", "", None, "a", "ab", "x" * 700 + "### $$$", "\u00e9\u4e2d  \n word word", "the " * 40_000]
    column = pa.array(texts, pa.string())
    got = np.vstack([x for _, x in quality.content(column)])
    for t, row in zip(texts, got):
        raw, words = (t or "").encode(), re.findall(rb"[^\x20\x09-\x0d]+", (t or "").encode())
        fold = re.sub(rb"[a-z\x80-\xff]", b"a", re.sub(rb"[A-Z]", b"A", re.sub(rb"[0-9]", b"0", raw)))
        four = Counter((int.from_bytes(fold[i:i + 4], "little") * 0x9E3779B1 & 0xFFFFFFFF) >> 32 - quality.BITS[1] for i in range(len(raw) - 3))
        words = [re.sub(rb"[A-Z]", lambda m: m[0].lower(), w) for w in words]
        three = Counter((int.from_bytes(raw[i:i + 3], "little") * 0x9E3779B1 & 0xFFFFFFFF) >> 32 - quality.BITS[0] for i in range(len(raw) - 2))
        want = np.zeros(1 << quality.BITS[0])
        for k, n in three.items():
            want[k] = (n / max(1, len(raw) - 2)) ** 0.5
        np.testing.assert_allclose(row[:len(want)], want, atol=1e-6)
        at, want = len(want), np.zeros(1 << quality.BITS[1])
        for k, n in four.items():
            want[k] = (n / max(1, len(raw) - 3)) ** 0.5
        np.testing.assert_allclose(row[at:at + len(want)], want, atol=1e-6)
        total = max(1, len(words))
        stats = [len(set(words)) / total, sum(a == b for a, b in zip(words, words[1:])) / total, max(Counter(words).values(), default=0) / total, not words]
        np.testing.assert_allclose(row[-quality.STATS:], stats, atol=1e-6)
        at += len(want)
        np.testing.assert_allclose(np.square(row[at:at + (1 << quality.BITS[2])]).sum(), bool(words), atol=1e-5)
    w = np.random.default_rng(1).standard_normal(quality.CONTENT)
    np.testing.assert_allclose(quality.content_scores(column, w), got.astype(float) @ w, atol=1e-4)


def test_views_are_separate():
    meta = quality._metadata("s", "en", None, 5)
    assert len(meta) == quality.METADATA  # the metadata view takes no text, the content view nothing else
    a, b = (np.vstack([x for _, x in quality.content(pa.array([t]))]) for t in ("one text", "another TEXT"))
    assert (a != b).any()


def test_co_training_hands_over_and_calibrates():
    rng = np.random.default_rng(5)
    n = 1400
    y = (rng.random(n) < 0.6).astype(float)
    x = rng.standard_normal((n, quality.CONTENT + quality.METADATA)).astype(np.float32)
    x[:, 0] += 4 * y
    x[:, -1] += 3 * y
    both = quality.CoTraining(x[:1000], y[:1000])
    both.train()
    both.hand_over(0, x[1000:1010], 1.0)
    assert [len(t) for t in both.taught] == [2, 1]
    both.train()
    both.calibrate()
    parts = both._parts(x[1010:])
    z = np.stack([a * (v @ w[:-1] + w[-1]) + b for v, w, (a, b) in zip(parts, both.fitted, both.model.platt)], 1)
    p = 1 / (1 + np.exp(-(z @ both.model.blend[:2] + both.model.blend[2])))
    assert ((p > 0.5) == (y[1010:] > 0)).mean() > 0.85
    raw = x[1010:, CONTENT_SLICE].astype(float) @ both.model.views[1][0] + both.model.views[1][1]
    np.testing.assert_allclose(raw, parts[1] @ both.fitted[1][:-1] + both.fitted[1][-1], atol=1e-2)


def test_ordinal_fit_reaches_the_largest_likelihood():
    rng = np.random.default_rng(2)
    n, f = 120, 3
    x = (rng.random((n, f)) < 0.5) * rng.integers(1, 4, (n, f)).astype(float)
    grade = np.digitize(x @ [1.0, -0.5, 0.8] + rng.logistic(size=n), [0.5, 1.5, 3.0])
    row, column = np.nonzero(x)
    sparse = toxicity.Sparse(n, f, row, column, x[row, column])
    w, cuts = toxicity.fit_ordinal(sparse, grade, 1e-3, 2000)
    assert (np.diff(cuts) > 0).all()

    def plain(w, cuts):  # the definition, row by row
        total = 0.0
        for xi, g in zip(x, grade):
            below = lambda j: 0.0 if j < 0 else 1.0 if j >= len(cuts) else 1 / (1 + np.exp(-(cuts[j] - xi @ w)))
            total += np.log(below(g) - below(g - 1))
        return total / n - 1e-3 * np.square(w).sum() / 2

    best = plain(w, cuts)
    assert abs(best - toxicity.likelihood(sparse, grade, w, cuts, 1e-3)) < 1e-9
    for _ in range(300):  # no point around is better
        assert plain(w + rng.normal(0, 0.03, f), np.sort(cuts + rng.normal(0, 0.03, len(cuts)))) <= best + 1e-5


def test_severity_is_the_expected_grade():
    model = toxicity.Ordinal(["bad$"], np.array([2.0]), np.array([0.5, 1.0, 3.0]))
    for text, n in (("", 0), (None, 0), ("Bad words", 1), ("bad bad; bad", 3)):
        eta = 2.0 * np.log1p(n)
        at_most = [0, *(1 / (1 + np.exp(-(c - eta))) for c in (0.5, 1.0, 3.0)), 1]
        grades = np.diff(at_most)
        assert abs(model.above([text]).sum() - (grades * np.arange(4)).sum()) < 1e-12


def test_without_labels_everything_stays(spark):
    docs = spark.createDataFrame(_docs(8)[0], SHAPE)
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert quality.score(docs, quality.fit(docs, none)).where("kept").count() == 8
    assert toxicity.score(docs, toxicity.fit(docs, none)).where("toxic").count() == 0
    assert toxicity.score(docs.limit(0), toxicity.fit(docs, none)).count() == 0
