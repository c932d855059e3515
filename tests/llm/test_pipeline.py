"""The pipeline stage by stage against brute force on each stage's own input, odd rows included."""

import hashlib
import random
import re

from motif_engine import _tokenizer_assets
import pyarrow as pa
import pytest

import corpus_pipeline
from motif_engine.llm import stages

SHAPE = "doc_id long, text string, lang string, source string, n_chars long"
INSULTS = "scoundrel villain wretch rascal".split()


def _words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    rng, rows, labels = random.Random(6), [], []
    vocabulary = ["".join(rng.choice("abdeilnorst") for _ in range(rng.randint(2, 8))) for _ in range(3000)]
    shared = [rng.choice(vocabulary) for _ in range(60)]
    for i in range(600):
        words = [rng.choice(vocabulary) for _ in range(rng.randint(40, 120))]
        bad, toxic = i % 6 == 1, i % 6 == 2
        if toxic:
            for k in (5, 15, 25):
                words[k] = rng.choice(INSULTS)
        if i % 12 == 0:
            words[10:10] = shared
        text = " ".join(w.upper() + "!!" if bad else w for w in words)
        rows.append((i, text, "en", f"s{i % 3}", len(text)))
        labels.append((i, int(not bad), int(toxic)))
    for i in range(0, 60, 6):  # exact and near copies of clean documents
        rows.append((700 + i, rows[i + 3][1], "en", "s1", 1))
        rows.append((800 + i, rows[i + 4][1] + " end", "en", "s1", 1))
    rows += [(900, None, None, None, None), (901, "", "en", "s0", 0), (902, " \n ", "en", "s0", 3), (903, "x " * 40_000, "en", "s0", 80_000), (None, rows[3][1], "en", "s0", 1)]
    folder = str(tmp_path_factory.mktemp("corpus"))
    spark.createDataFrame(rows, SHAPE).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([x for x in labels if x[0] < 400], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return folder, {i: (bool(q), bool(t)) for i, q, t in labels}


def _table(df):
    return sorted(((r.doc_id, r.text) for r in df.collect()), key=str)


def test_every_stage_on_what_the_one_before_kept(spark, corpus):
    folder, truth = corpus
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    before = _table(docs)
    good = stages.quality(spark, docs, folder)
    assert good.columns == docs.columns
    kept = _table(good)
    gone = {d for d, _ in before} - {d for d, _ in kept}
    assert gone <= {i for i, (q, _) in truth.items() if not q} | {900, 901, 902, 903} and len(gone & set(truth)) >= 98
    assert [t for d, t in kept] == [t for d, t in before if d not in gone]

    clean = stages.toxic(spark, good, folder)
    after = _table(clean)
    gone = {d for d, _ in kept} - {d for d, _ in after}
    assert gone <= {i for i, (_, t) in truth.items() if t} and len(gone) >= 98

    unique = stages.near_duplicates(spark, clean, folder)
    sets = {}
    for d, t in after:
        w = _words(t.lower() if t else "")
        sets[d] = {tuple(w[i:i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    root = {d: d for d in sets if d is not None}
    for _ in range(3):
        for a in root:
            for b in root:
                if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                    root[a] = root[b] = min(root[a], root[b])
    left = _table(unique)
    assert left == [(d, t) for d, t in after if d is None or root[d] == d]

    cut = stages.substrings(spark, unique, folder)
    starts = {}
    for d, t in left:
        w = _words(t)
        for i in range(len(w) - 12):
            if d is not None:
                starts[tuple(w[i:i + 13])] = min(starts.get(tuple(w[i:i + 13]), d), d)
    want = []
    for d, t in left:
        w, lost = _words(t), set()
        for i in range(len(w) - 12):
            if d is not None and starts[tuple(w[i:i + 13])] < d:
                lost.update(range(i, i + 13))
        want.append((d, " ".join(x for i, x in enumerate(w) if i not in lost)))
    assert sorted(((d, " ".join(_words(t))) for d, t in _table(cut)), key=str) == sorted(want, key=str)
    assert any(len(_words(t)) != len(_words(u)) for (_, t), (_, u) in zip(left, want))

    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    packed = stages.packed(spark, cut, folder).collect()
    sizes = sorted(len(library.encode(t or "", add_special_tokens=False).ids) + 1 for _, t in _table(cut))
    assert sorted(r.doc_tokens for r in packed if not r.start) == sizes and sum(r.length for r in packed) == sum(sizes)


def test_run_is_the_stages_in_turn(spark, corpus):
    folder, _ = corpus
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, folder)
    key = lambda rows: sorted((r.doc_id or -1, r.start, r.length, r.ids_crc32) for r in rows if r.length == r.doc_tokens)
    digest = lambda rows: hashlib.sha256(str(sorted((r.doc_id or -1, r.doc_tokens) for r in rows if not r.start)).encode()).hexdigest()
    one, two = docs.collect(), corpus_pipeline.run(spark, folder).collect()
    assert digest(one) == digest(two) and sum(r.length for r in one) == sum(r.length for r in two)
    assert len(key(one)) > 0


def test_stages_of_an_empty_table_and_of_clashing_columns(spark, corpus):
    folder, _ = corpus
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), folder).count() == 0, name
    odd = docs.selectExpr("doc_id", "text", "lang", "source", "n_chars", "1 as d1", "'x' as family", "2 as fold", "'y' as kept", "3L as _part", "'z' as band").limit(50)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, odd, folder).columns == odd.columns, name
    assert stages.packed(spark, odd, folder).count() >= 50


def test_stages_begin_without_what_others_left_in_a_worker(spark):
    """A worker that has packed holds no tokenizer and no remembered pieces once another stage has had it."""
    from motif_engine.llm import packing, substring, workers

    docs = spark.createDataFrame([(i, f"some words of text number {i} " * 20) for i in range(40)], "doc_id long, text string").repartition(1)

    def held(batches):
        for _ in batches:
            yield pa.RecordBatch.from_arrays([pa.array([packing.tokenizer.cache_info().currsize])], names=["n"])

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    packing.tokenizer(path)
    assert list(workers.lean(iter, "tokenizer")([1])) == [1] and packing.tokenizer.cache_info().currsize == 1
    assert list(workers.lean(iter)([1])) == [1] and packing.tokenizer.cache_info().currsize == 0
    packing.pack(docs, path).count()
    for _ in range(12):  # every idle worker has its turn
        substring.profile(docs, substring.WINDOW).select("d1").agg({"d1": "max"}).first()
    assert docs.mapInArrow(held, "n long").agg({"n": "max"}).first()[0] == 0
