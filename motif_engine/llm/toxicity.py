"""Toxicity by a cumulative-link ordinal regression on sparse word features.

One weight vector is shared by all thresholds: the chance of a grade above j is the
logistic of (w.x - cut_j), with ordered cuts. Features are logarithmic counts of
lower-cased letter words and of their beginnings (``STEMS`` letters), so a form that no
training row has counts by its stem. They are screened on the fitting sample: a feature
takes part when its share among toxic rows differs from that among clean ones by
``SCREEN`` standard errors.

The given labels only say toxic or not. Grades of toxic training rows come from other
rows: the sample is dealt into ``FOLDS`` folds, and a model screened and fitted on the
others, without this fold, rates each row of a fold; toxic rows above the first and second
third of those ratings get grades 2 and 3. The same ratings choose the ridge (the largest
likelihood) and the least chance of a grade above zero that makes a row toxic (the largest
share of toxic rows caught less that of clean rows caught). The model that scores is
fitted on all of the sample.

The fit is bounded by ``LABELLED`` labelled rows of smallest id hash; scoring reads every
whole text in one pass without a shuffle.

Defined results: null or empty text has no words and gets the score of an empty feature
row; every row has its own score; with no labelled row, or labels of one class only,
severity is 0 and nothing is toxic; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.llm.linear import chosen, sigmoid
from motif_engine.llm.store import materialise
from motif_engine.llm.workers import lean

LABELLED, SCREEN = 10_000, 4.0
#: Letters of a word's beginnings.
STEMS = range(4, 9)
#: Grades of toxic rows.
GRADES = 3
#: Ridges to choose from; the first, and the threshold, hold where the sample is too small to choose.
RIDGES, THRESHOLD, FOLDS = (3e-4, 3e-5), 0.5, 3
_WORD = re.compile(r"[^\W\d_]+")


def words(text: str | None) -> Counter:
    return Counter(_WORD.findall((text or "").lower()))


def parts(word: str) -> list[str]:
    """The features of a word: itself, marked by its end, and its beginnings."""
    return [word + "$", *(word[:n] for n in STEMS if n < len(word))]


class Terms:
    """Chosen features and their places; words of other beginnings are passed over by one look-up."""

    def __init__(self, terms: list[str]):
        self.at = {t: i for i, t in enumerate(terms)}
        self.heads = {t.rstrip("$")[:STEMS[0]] for t in terms}

    def of(self, counts: Counter) -> list[tuple[list[int], int]]:
        """Places of the features of each word that has some, and the word's count."""
        found = []
        for word in counts:
            if word[:STEMS[0]] in self.heads:
                places = [self.at[t] for t in parts(word) if t in self.at]
                if places:
                    found.append((places, counts[word]))
        return found

    def sums(self, counts: Counter) -> Counter:
        """How often the text has each feature."""
        out = Counter()
        for places, n in self.of(counts):
            for k in places:
                out[k] += n
        return out


class Ordinal:
    """A fitted model: features with weights, ordered cuts, and the chance from which a row is toxic."""

    def __init__(self, terms: list[str], weights: np.ndarray, cuts: np.ndarray, threshold: float = THRESHOLD):
        self.terms, self.weights = Terms(terms), weights.tolist()
        self.cuts, self.threshold = cuts, threshold

    def above(self, texts) -> np.ndarray:
        """Chances of a grade above 0, 1, ...; a row a text."""
        if not len(self.cuts):
            return np.zeros((len(texts), 1))
        eta = np.zeros(len(texts))
        for i, text in enumerate(texts):
            for k, n in sorted(self.terms.sums(words(text)).items()):
                eta[i] += self.weights[k] * np.log1p(n)
        return sigmoid(eta[:, None] - self.cuts[None, :])


class Sparse:
    """Rows of a sample as (row, feature, value) entries."""

    def __init__(self, rows: int, width: int, row: np.ndarray, column: np.ndarray, value: np.ndarray):
        self.rows, self.width = rows, width
        self.row, self.column, self.value = row, column, value

    def times(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, self.value * w[self.column], self.rows)

    def sums(self, by_row: np.ndarray) -> np.ndarray:
        return np.bincount(self.column, self.value * by_row[self.row], self.width)

    def part(self, rows: np.ndarray, columns: np.ndarray) -> "Sparse":
        """The rows and features of two masks, numbered anew."""
        use = rows[self.row] & columns[self.column]
        return Sparse(int(rows.sum()), int(columns.sum()), (np.cumsum(rows) - 1)[self.row[use]], (np.cumsum(columns) - 1)[self.column[use]], self.value[use])


def _edges(eta: np.ndarray, cuts: np.ndarray, grade: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Chances of a grade below that of each row, and of one up to it."""
    n = len(eta)
    edge = np.hstack([np.zeros((n, 1)), sigmoid(cuts[None, :] - eta[:, None]), np.ones((n, 1))])
    return edge[np.arange(n), grade], edge[np.arange(n), grade + 1]


def likelihood(x: Sparse, grade: np.ndarray, w: np.ndarray, cuts: np.ndarray, ridge: float) -> float:
    """Penalised mean log-likelihood of grades 0, 1, ..."""
    low, high = _edges(x.times(w), cuts, grade)
    return float(np.log(np.maximum(high - low, 1e-12)).mean() - ridge * np.square(w).sum() / 2)


def fit_ordinal(x: Sparse, grade: np.ndarray, ridge: float = RIDGES[0], steps: int = 250, rate: float = 0.08):
    """Shared weights and ordered cuts that maximise the penalised likelihood (Adam steps)."""
    n, f, k = x.rows, x.width, int(grade.max())
    share = np.array([(grade > j).mean() for j in range(k)]).clip(1e-6, 1 - 1e-6)
    base = -np.log(share / (1 - share))
    par = np.concatenate([np.zeros(f), base[:1], np.log(np.maximum(np.diff(base), 0.05))])
    first, second = np.zeros_like(par), np.zeros_like(par)
    for t in range(1, steps + 1):
        w, cuts = par[:f], np.cumsum(np.concatenate([par[f:f + 1], np.exp(par[f + 1:])]))
        low, high = _edges(x.times(w), cuts, grade)
        p = np.maximum(high - low, 1e-9)
        g_w = x.sums((low + high - 1) / n) - ridge * w
        g_cut = np.zeros(k)
        np.add.at(g_cut, grade[grade < k], (high * (1 - high) / p)[grade < k] / n)
        np.add.at(g_cut, grade[grade > 0] - 1, -(low * (1 - low) / p)[grade > 0] / n)
        tail = np.cumsum(g_cut[::-1])[::-1]
        grad = np.concatenate([g_w, tail[:1], tail[1:] * np.exp(par[f + 1:])])
        first, second = 0.9 * first + 0.1 * grad, 0.999 * second + 0.001 * grad ** 2
        par = par + rate * (1 - t / steps) ** 0.5 * (first / (1 - 0.9 ** t)) / (np.sqrt(second / (1 - 0.999 ** t)) + 1e-8)
    return par[:f], np.cumsum(np.concatenate([par[f:f + 1], np.exp(par[f + 1:])]))


def fit(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED) -> Ordinal:
    """Fit on at most ``labelled`` rows of ``labels(doc_id, toxic)``."""
    nothing = Ordinal([], np.zeros(0), np.zeros(0))
    known = labels.where("toxic is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(
        F.max(F.col("toxic").cast("int")).alias("y"))
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    few = materialise(chosen(known.join(ids, "doc_id", "left_semi"), labelled).join(known, "doc_id"), "sampleids")
    size = {r.y: r.n for r in few.groupBy("y").agg(F.count("*").alias("n")).collect()}
    if len(size) < 2:
        return nothing

    def count(batches):
        for b in batches:
            for i in range(0, len(b), 256):
                part = b.slice(i, 256)
                found = [words(t) for t in part.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([
                    part.column(0), part.column(1), pa.array([list(c) for c in found], pa.list_(pa.string())),
                    pa.array([list(c.values()) for c in found], pa.list_(pa.int64()))], names=["doc_id", "y", "words", "counts"])

    # ids are bounded by the parameter, so the broadcast is too
    rows = materialise(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(few), "doc_id").select(
        "doc_id", "y", "text").mapInArrow(lean(count), "doc_id long, y int, words array<string>, counts array<long>").groupBy("doc_id", "y").agg(
        F.min(F.struct("words", "counts")).alias("w")).select(
        "doc_id", "y", F.pmod(F.xxhash64(F.lit(3), "doc_id"), F.lit(FOLDS)).cast("int").alias("fold"), "w.words", "w.counts"), "samplewords")
    told_names = [f"{kind}{fold}" for fold in range(FOLDS) for kind in ("good", "bad")]

    def tally(batches):
        for b in batches:
            seen = {}
            for fold, y, listed in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist()):
                for t in {t for word in listed for t in parts(word)}:
                    seen.setdefault(t, [0] * (2 * FOLDS))[2 * fold + y] += 1
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(seen), pa.string()), *(pa.array([n[i] for n in seen.values()], pa.int64()) for i in range(2 * FOLDS))],
                names=["term", *told_names])

    told = materialise(rows.select("fold", "y", "words").mapInArrow(
        lean(tally), "term string, " + ", ".join(f"{n} long" for n in told_names)).groupBy("term").agg(
        *(F.sum(c).alias(c) for c in told_names)), "told")
    sizes = np.zeros((FOLDS, 2), np.int64)
    for r in rows.groupBy("fold", "y").agg(F.count("*").alias("n")).collect():
        sizes[r.fold, r.y] = r.n
    terms, used = _screened(told, sizes)
    if not terms or not used[:, -1].any():
        return nothing
    x, y, fold = _sample(rows, terms)
    everything = np.ones(len(y), bool)
    ridge, threshold, grade = RIDGES[0], THRESHOLD, y
    if sizes.min() and used.any(0).all():
        rated = {r: np.zeros(len(y)) for r in RIDGES}
        for f in range(FOLDS):
            for r in RIDGES:
                w, cuts = fit_ordinal(x.part(fold != f, used[:, f]), y[fold != f], r)
                rated[r][fold == f] = x.part(fold == f, used[:, f]).times(w) - cuts[0]
        gain = {r: np.log(np.where(y == 1, sigmoid(z), 1 - sigmoid(z)).clip(1e-9)).mean() for r, z in rated.items()}
        ridge = max(RIDGES, key=gain.get)
        threshold = _threshold(sigmoid(rated[ridge]), y)
        steps = np.quantile(rated[ridge][y == 1], np.arange(1, GRADES) / GRADES)
        grade = np.where(y == 1, 1 + np.searchsorted(steps, rated[ridge], "left"), 0)
        grade = np.unique(grade, return_inverse=True)[1]  # grades that do not occur close up
    w, cuts = fit_ordinal(x.part(everything, used[:, -1]), grade, ridge)
    return Ordinal([t for t, u in zip(terms, used[:, -1]) if u], w, cuts, threshold)


def _screened(told: DataFrame, sizes: np.ndarray) -> tuple[list[str], np.ndarray]:
    """Features that pass the screen, and where: a column for the sample without each fold, the last for all of it.

    Their number is bounded by the words of the sample, whose rows a parameter bounds."""
    folds, wanted = len(sizes), []
    for f in [*range(folds), None]:
        use = [k for k in range(folds) if k != f]
        good, bad = (max(1, int(sizes[use, y].sum())) for y in (0, 1))
        g, b = (sum((F.col(f"{kind}{k}") for k in use), F.lit(0)) for kind in ("good", "bad"))
        p = (b + g) / (good + bad)
        z = (b / bad - g / good) / F.sqrt(p * (1 - p) * (1 / bad + 1 / good) + 1e-12)
        wanted.append((F.abs(z) >= SCREEN).alias(f"u{folds if f is None else f}"))
    found = told.select("term", *wanted).where(" or ".join(f"u{f}" for f in range(folds + 1))).orderBy("term").collect()
    return [r.term for r in found], np.array([r[1:] for r in found], bool).reshape(len(found), folds + 1)


def _sample(rows: DataFrame, names: list[str]) -> tuple[Sparse, np.ndarray, np.ndarray]:
    """Features, label and fold of the fitting rows; what comes back is bounded by the sample."""
    terms = Terms(names)

    def run(batches):
        for b in batches:
            found = [terms.sums(dict(zip(listed, n))) for listed, n in zip(b.column(3).to_pylist(), b.column(4).to_pylist())]
            yield pa.RecordBatch.from_arrays(
                [*(b.column(i) for i in range(3)), pa.array([list(c) for c in found], pa.list_(pa.int32())),
                 pa.array([list(c.values()) for c in found], pa.list_(pa.int64()))], names=["doc_id", "fold", "y", "places", "counts"])

    t = rows.select("doc_id", "fold", "y", "words", "counts").mapInArrow(
        lean(run), "doc_id long, fold int, y int, places array<int>, counts array<long>").toArrow().sort_by("doc_id").combine_chunks()
    places, counts = t.column("places").combine_chunks(), t.column("counts").combine_chunks()
    x = Sparse(len(t), len(names), np.repeat(np.arange(len(t)), places.value_lengths().to_numpy()),
               places.flatten().to_numpy(), np.log1p(counts.flatten().to_numpy()))
    return x, t.column("y").to_numpy(), t.column("fold").to_numpy()


def _threshold(p: np.ndarray, y: np.ndarray) -> float:
    """The middle of the chances that part toxic from clean rows best."""
    order = np.argsort(-p, kind="stable")
    p, y = p[order], y[order]
    last = np.append(p[1:] < p[:-1], True)
    gain = np.where(last, np.cumsum(y) / y.sum() - np.cumsum(1 - y) / (1 - y).sum(), -np.inf)
    at = int(np.argmax(gain))
    return float((p[at] + p[min(at + 1, len(p) - 1)]) / 2)


def score(docs: DataFrame, model: Ordinal, threshold: float | None = None) -> DataFrame:
    """``doc_id, severity, p_toxic, toxic`` of every row; severity is the expected grade."""
    threshold = model.threshold if threshold is None else threshold

    def run(batches):
        for b in batches:
            for i in range(0, len(b), 256):
                part = b.slice(i, 256)
                above = model.above(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(above.sum(1)), pa.array(above[:, 0].copy())], names=["doc_id", "severity", "p_toxic"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        lean(run), "doc_id long, severity double, p_toxic double").withColumn("toxic", F.col("p_toxic") >= threshold)


def keep(docs: DataFrame, model: Ordinal, threshold: float | None = None) -> DataFrame:
    """The rows of ``docs`` that are not toxic, with all their columns, in one pass."""
    threshold = model.threshold if threshold is None else threshold
    at = docs.columns.index("text")

    def run(batches):
        for b in batches:
            for i in range(0, len(b), 256):
                part = b.slice(i, 256)
                yield part.filter(pa.array(model.above(part.column(at).to_pylist())[:, 0] < threshold))

    return docs.mapInArrow(lean(run), docs.schema)
