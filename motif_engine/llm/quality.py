"""Quality classification by co-training over two views of a document.

The content view sees the text alone: hashed three-byte grams, four-byte grams in which
letters stand for their case and digits for each other, words and word pairs (lower-cased) as roots of their shares
of the text, the share of different words, of immediate repeats and of the commonest word. The metadata view sees the record alone: source, language, the
host of a url if there is one, and the recorded length.

Each view is a logistic regression on the features whose means among good and bad rows
differ by ``SCREEN`` standard errors. In every round both views score all documents without
a label, and each hands its most confident ones, with its own guess as label, to the other:
at most ``GIVE`` a round, good and bad ones in the shares of the labels, and only those it is sure
of. Views are then calibrated (Platt) on a fold of labelled rows that neither trained on,
and a two-weight logistic regression of the calibrated log-odds gives the score of every
document.

The fit is bounded by ``LABELLED`` labelled rows of smallest id hash and by what is handed
over. Scoring reads every whole text, in one pass without a shuffle.

Defined results: null text is the empty text and a null in any metadata column a value of
its own; every row has its own score; with no labelled row, or labels of one class only,
every score is the share of good labels (1 without any); an empty table gives no rows.
Ids of labelled rows that repeat count once.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.llm.linear import chosen, logistic, sigmoid
from motif_engine.llm.store import materialise
from motif_engine.llm.words import grams, row_of, slices, word_hashes
from motif_engine.llm.workers import lean

#: Labelled rows of the fit; co-training rounds, documents handed over a round, and how sure a view must be;
#: standard errors between good and bad rows from which a feature takes part.
LABELLED, ROUNDS, GIVE, SURE, SCREEN = 6_000, 2, 512, 0.9, 4.0
#: Bits of the hashed features of each kind: three-byte grams, folded four-byte grams, words, word pairs; sizes
#: of the metadata kinds.
BITS = (8, 9, 8, 7)
SOURCES, LANGUAGES, HOSTS = 48, 16, 32
THRESHOLD = 0.5
#: Statistics of a text; bytes of texts whose grams are held at once.
STATS, SLICE = 4, 125_000
CONTENT = sum(1 << b for b in BITS) + STATS
METADATA = SOURCES + LANGUAGES + HOSTS + 3
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[ord("a"):ord("z") + 1] = _FOLD[0x80:] = ord("a")
_FOLD[ord("A"):ord("Z") + 1] = ord("A")
_FOLD[ord("0"):ord("9") + 1] = ord("0")
_COLUMNS = {"text": "string", "source": "string", "lang": "string", "url": "string", "n_chars": "long"}


def _bucket(text: str, n: int) -> int:
    return zlib.crc32(text.encode("utf-8", "surrogatepass")) % n


def _events(data: np.ndarray, offsets: np.ndarray):
    """``(row, bucket)`` of each gram, word and word pair of a slice, kind by kind, and the texts' statistics."""
    n, kinds = len(offsets) - 1, []
    data = np.ascontiguousarray(data)
    three = data[:-2].astype(np.uint32) | data[1:-1].astype(np.uint32) << np.uint32(8) | data[2:].astype(np.uint32) << np.uint32(16)
    row = np.repeat(np.arange(n, dtype=np.int32), np.diff(offsets))
    inside = row[:-2] == row[2:]
    kinds.append((row[:-2][inside], (three * np.uint32(0x9E3779B1) >> np.uint32(32 - BITS[0]))[inside].astype(np.int32)))
    folded = _FOLD[data].astype(np.uint32)
    four = folded[:-3] | folded[1:-2] << np.uint32(8) | folded[2:-1] << np.uint32(16) | folded[3:] << np.uint32(24)
    inside = row[:-3] == row[3:]
    kinds.append((row[:-3][inside], (four * np.uint32(0x9E3779B1) >> np.uint32(32 - BITS[1]))[inside].astype(np.int32)))
    h, first = word_hashes(data, offsets, lower=True)
    word_row = row_of(first)
    kinds.append((word_row, (h >> np.uint64(64 - BITS[2])).astype(np.int64)))
    pair = grams(h, 2)
    inside = word_row[:-1] == word_row[1:]
    kinds.append((word_row[:-1][inside], (pair >> np.uint64(64 - BITS[3]))[inside].astype(np.int64)))
    words = np.diff(first)
    stats = np.zeros((n, STATS))
    if len(h):
        order = np.lexsort((h, word_row))
        r, k = word_row[order], h[order]
        new = np.ones(len(k), bool)
        new[1:] = (k[1:] != k[:-1]) | (r[1:] != r[:-1])
        begin = np.flatnonzero(new)
        size = np.diff(np.append(begin, len(k)))
        most = np.zeros(n)
        np.maximum.at(most, r[begin], size)
        again = np.bincount(word_row[1:][(h[1:] == h[:-1]) & (word_row[1:] == word_row[:-1])], minlength=n)
        total = np.maximum(words, 1)
        stats[:, :3] = np.stack([np.bincount(r[begin], minlength=n), again, most], 1) / total[:, None]
    stats[:, 3] = words == 0
    return kinds, stats


def _metadata(source, lang, url, n_chars) -> np.ndarray:
    out = np.zeros(METADATA, np.float32)
    out[_bucket(str(source), SOURCES)] = 1
    out[SOURCES + _bucket(str(lang), LANGUAGES)] = 1
    out[SOURCES + LANGUAGES + _bucket(str(url).split("://")[-1].split("/")[0], HOSTS)] = 1
    out[-3:] = np.log1p(max(0, n_chars or 0)) / 10, n_chars is None, url is None
    return out


def content(column: pa.Array):
    """``(first_row, features)`` a slice of texts."""
    for at, data, offsets in slices(column, SLICE):
        kinds, stats = _events(data, offsets)
        n, parts = len(offsets) - 1, []
        for (row, bucket), bits in zip(kinds, BITS):
            counts = np.bincount(row * (1 << bits) + bucket, minlength=n << bits).reshape(n, -1)
            parts.append(np.sqrt(counts / np.maximum(1, counts.sum(1, keepdims=True))))
        yield at, np.hstack([*parts, stats]).astype(np.float32)


def content_scores(column: pa.Array, weights: np.ndarray) -> np.ndarray:
    """``features @ weights`` of all texts, a slice at a time."""
    out = np.zeros(len(column))
    for at, x in content(column):
        out[at:at + len(x)] = x @ weights
    return out


class Model:
    """Two views on raw features, their calibrations and the blend; small, and shipped to the executors."""

    def __init__(self, prior: float):
        self.prior, self.views = prior, None
        self.platt, self.blend = [(1.0, 0.0)] * 2, None

    def logits(self, texts: pa.Array, meta: np.ndarray) -> np.ndarray:
        """Calibrated log-odds of both views, a column each."""
        (w, b), (v, c) = self.views
        raw = content_scores(texts, w) + b, meta @ v + c
        return np.clip(np.stack([a * z + k for z, (a, k) in zip(raw, self.platt)], 1), -20, 20)

    def score(self, texts: pa.Array, meta: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Score, content probability and metadata probability."""
        if self.views is None:
            return tuple(np.full(len(meta), self.prior) for _ in range(3))
        z = self.logits(texts, meta)
        both = z @ self.blend[:2] + self.blend[2] if self.blend is not None else z.sum(1)
        return sigmoid(both), sigmoid(z[:, 0]), sigmoid(z[:, 1])


class CoTraining:
    """The fitting rows of both views, which grow by what the views hand each other."""

    def __init__(self, x: np.ndarray, y: np.ndarray, ridge: float = 1e-3):
        self.model, self.ridge = Model(float(y.mean()) if len(y) else 1.0), ridge
        held = np.arange(len(y)) % 4 == 3
        self.ready = len(set(y[~held].tolist())) == 2 and len(set(y[held].tolist())) == 2
        if self.ready:
            a, b = (x[~held][y[~held] == v] for v in (0, 1))
            self.mean, self.scale = x[~held].mean(0), np.maximum(x[~held].std(0), 1e-3)
            told = np.abs(a.mean(0) - b.mean(0)) >= SCREEN * self.scale * np.sqrt(1 / len(a) + 1 / len(b))
            self.use = np.flatnonzero(told[:CONTENT]), CONTENT + np.flatnonzero(told[CONTENT:])  # other features weigh nothing
            self.held = self._parts(x[held]), y[held]
            self.taught = [[(v, y[~held])] for v in self._parts(x[~held])]

    def _parts(self, x: np.ndarray) -> list[np.ndarray]:
        return [((x[:, at] - self.mean[at]) / self.scale[at]).astype(np.float32) for at in self.use]

    def train(self) -> None:
        """Both views on what they have been taught, as weights of raw features."""
        self.fitted = [logistic(np.vstack([a for a, _ in t]), np.concatenate([b for _, b in t]), self.ridge) for t in self.taught]
        self.model.views = []
        for w, at, (begin, end) in zip(self.fitted, self.use, ((0, CONTENT), (CONTENT, CONTENT + METADATA))):
            raw = np.zeros(CONTENT + METADATA)
            raw[at] = w[:-1] / self.scale[at]
            self.model.views.append((raw[begin:end], float(w[-1] - self.mean[begin:end] @ raw[begin:end])))

    def hand_over(self, view: int, x: np.ndarray, label: float) -> None:
        """Teach ``view`` documents that the other one is sure of."""
        if len(x):
            self.taught[view].append((self._parts(x)[view], np.full(len(x), label)))

    def calibrate(self) -> None:
        views, y = self.held
        raw = [np.clip(v @ w[:-1] + w[-1], -20, 20) for v, w in zip(views, self.fitted)]
        fitted = [logistic(z[:, None], y, 1e-3, 400) for z in raw]
        self.model.platt = [(max(0.05, float(f[0])), float(f[1])) for f in fitted]
        z = np.clip(np.stack([a * r + b for r, (a, b) in zip(raw, self.model.platt)], 1), -20, 20)
        self.model.blend = logistic(z, y, 1e-3, 400)


def _record(docs: DataFrame) -> DataFrame:
    """The id and the columns that the views read; a column that is missing is null."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), *[
        (F.col(c) if c in docs.columns else F.lit(None)).cast(k).alias(c) for c, k in _COLUMNS.items()])


def _meta_rows(part: pa.RecordBatch, columns) -> np.ndarray:
    rows = zip(*(part.column(c).to_pylist() if c is not None else [None] * len(part) for c in columns))
    return np.stack([_metadata(*r) for r in rows]) if len(part) else np.zeros((0, METADATA), np.float32)


def _features(docs: DataFrame, few: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Ids and features of the rows of ``docs`` whose ids are in ``few``, a set bounded by the callers' parameters."""

    def run(batches):
        for b in batches:
            meta = _meta_rows(b, range(2, 6))
            for at, x in content(b.column(1)):
                rows = np.hstack([x, meta[at:at + len(x)]])
                yield pa.RecordBatch.from_arrays([b.column(0).slice(at, len(x)), pa.array([r.tobytes() for r in rows], pa.binary())], names=["doc_id", "x"])

    t = _record(docs).join(F.broadcast(few.select("doc_id")), "doc_id").mapInArrow(lean(run), "doc_id long, x binary").groupBy("doc_id").agg(
        F.min("x").alias("x")).toArrow()
    x, at = np.empty((len(t), CONTENT + METADATA), np.float32), 0
    for chunk in t.column("x").chunks:
        for raw in chunk:
            x[at] = np.frombuffer(raw.as_buffer(), np.float32)
            at += 1
    names = t.column("doc_id").to_numpy()
    del t
    order = np.argsort(names, kind="stable")
    return names[order], x[order]


def fit(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED, rounds: int = ROUNDS, give: int = GIVE) -> Model:
    """Fit on at most ``labelled`` rows of ``labels(doc_id, quality)`` and ``give`` others a round."""
    known = labels.where("quality is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(
        F.min(F.col("quality").cast("int")).alias("y"))
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    few = materialise(chosen(known.join(ids, "doc_id", "left_semi"), labelled).join(known, "doc_id"), "sampleids")
    label = {r.doc_id: float(r.y) for r in few.collect()}
    if not label:
        return Model(1.0)
    names, x = _features(docs, few)
    y = np.array([label[d] for d in names.tolist()])
    order = np.argsort([zlib.crc32(str(d).encode()) for d in names.tolist()], kind="stable")
    both = CoTraining(x[order], y[order])
    if not both.ready:
        return both.model
    given: list[int] = []
    for _ in range(rounds):
        both.train()
        # every document without a label is scored; the top of each list is bounded by ``give``
        open_ = materialise(_scored(docs, both.model).select("doc_id", "text_score", "metadata_score").where("doc_id is not null").join(
            known, "doc_id", "left_anti"), "scored")
        free = open_.join(F.broadcast(docs.sparkSession.createDataFrame([(d,) for d in given], "doc_id long")), "doc_id", "left_anti") if given else open_
        lists = {}
        for view, name in enumerate(("text_score", "metadata_score")):
            for value, sure in ((1.0, F.col(name)), (0.0, 1 - F.col(name))):
                share = max(1, round(give / 2 * (both.model.prior if value else 1 - both.model.prior)))
                top = free.where(sure >= SURE).orderBy(sure.desc(), F.xxhash64("doc_id"), "doc_id").limit(share)
                lists[1 - view, value] = [r.doc_id for r in top.select("doc_id").collect()]
        chosen_ids = sorted({d for v in lists.values() for d in v})
        if not chosen_ids:
            break
        found, rows = _features(docs, docs.sparkSession.createDataFrame([(d,) for d in chosen_ids], "doc_id long"))
        place = {d: i for i, d in enumerate(found.tolist())}
        for (view, value), listed in lists.items():
            both.hand_over(view, rows[[place[d] for d in listed]], value)
        given += chosen_ids
    both.train()
    both.calibrate()
    return both.model


def _scored(docs: DataFrame, model: Model) -> DataFrame:
    def run(batches):
        for b in batches:
            for i in range(0, len(b), 256):
                part = b.slice(i, 256)
                s = model.score(part.column(1), _meta_rows(part, range(2, 6)))
                yield pa.RecordBatch.from_arrays([part.column(0), *map(pa.array, s)], names=["doc_id", "quality_score", "text_score", "metadata_score"])

    return _record(docs).mapInArrow(lean(run), "doc_id long, quality_score double, text_score double, metadata_score double")


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """``doc_id, quality_score, text_score, metadata_score, kept`` of every row."""
    return _scored(docs, model).withColumn("kept", F.col("quality_score") >= threshold)


def keep(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` that are not rejected, with all their columns, in one pass."""
    at = {c: docs.columns.index(c) if c in docs.columns else None for c in _COLUMNS}

    def run(batches):
        for b in batches:
            for i in range(0, len(b), 256):
                part = b.slice(i, 256)
                s, _, _ = model.score(part.column(at["text"]), _meta_rows(part, [at[c] for c in ("source", "lang", "url", "n_chars")]))
                yield part.filter(pa.array(s >= threshold))

    return docs.mapInArrow(lean(run), docs.schema)
