"""Repeated passages of documents by FM-indexes of content shards.

A window is ``WINDOW`` consecutive words. The smallest hash among a window's short grams
is its anchor, so equal windows have equal anchors, and consecutive windows mostly share
theirs. Anchors that only one document has can't repeat and go first. The words of each
run of windows under a repeated anchor form a segment; equal segments are combined before
the shuffle and keep their smallest document. A shard gets all segments of its anchors,
builds an FM-index and streams its segments against it: the matching statistics of each
place, up to the length of a window, tell which intervals repeat, and the smallest
document that has each. An anchor of very many documents whose runs of windows differ
from document to document is dealt out window by window, so no passage gathers in one
shard; where those runs are alike they are combined, however many documents have them.

A document whose words equal those of a smaller one is removed whole, without a search.

Defined results: null text has no words; rows that repeat an id have a result each, by
their own text, and neither remove words of each other nor, as one document, of
themselves; rows with a null id neither remove nor lose words; columns besides id and
text are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.llm.fm_index import earliest
from motif_engine.llm.store import discard, materialise
from motif_engine.llm.words import SPACE, grams, mix, row_of, slices, spans, word_hashes
from motif_engine.llm.workers import lean

WINDOW, GRAM = 13, 4
#: Documents of an anchor, and digests of its runs of windows out of 64, beyond which its windows are dealt out
#: one by one: 56 digests stand for about 130 different runs.
FREQUENT, ALIKE = 1000, 56
#: Windows of a segment at most; bytes kept of each word hash; tokens of an index, about.
RUN, BYTES, SHARD = 64, 6, 300_000
_EMPTY = hashlib.sha256(b"").hexdigest()


def anchors(h: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> np.ndarray:
    """The anchor of the window at each word (windows across rows included)."""
    g = grams(h, gram)
    n = len(h) - window + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    width, low, span = window - gram + 1, g, 1
    while span * 2 <= width:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    return np.minimum(low[:n], low[width - span:width - span + n])


def _inside(first: np.ndarray, total: int, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of windows that lie in one row, and their rows."""
    row = row_of(first)
    n = max(0, total - window + 1)
    at = np.flatnonzero(row[:n] == row[window - 1:]) if n else np.zeros(0, np.int64)
    return at, row[at]


def _digest(h: np.ndarray, first: np.ndarray, other: bool = False) -> np.ndarray:
    """A digest of the word sequence of each row; ``other`` gives a second, independent one."""
    if not len(h):
        return np.zeros(len(first) - 1, np.int64)
    place = mix((np.arange(len(h)) - first[row_of(first)] + 1).astype(np.uint64))
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(mix(h + place * np.uint64(0x2545F4914F6CDD1D)) if other else mix(h ^ place), out=total[1:])
    return (total[first[1:]] - total[first[:-1]]).view(np.int64)


def _changes(*columns: np.ndarray) -> np.ndarray:
    """Whether each place differs from the one before it in some column."""
    new = np.ones(len(columns[0]), bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return new


def profile(docs: DataFrame, window: int) -> DataFrame:
    """``(doc_id, n_words, whole_sha256, d1, d2, anchors, runs)`` of every row; ``runs`` has a digest, from 0 to
    63, of the windows under each anchor. Map only."""
    names = ["doc_id", "n_words", "whole_sha256", "d1", "d2", "anchors", "runs"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at, data, offsets in slices(b.column(1)):
                h, first = word_hashes(data, offsets)
                n = len(first) - 1
                raw = data.tobytes()
                sha = [hashlib.sha256(b" ".join(raw[i:j].split())).hexdigest() for i, j in zip(offsets[:-1], offsets[1:])]
                where, rows = _inside(first, len(h), window)
                a = anchors(h, window)[where] if len(where) else np.zeros(0, np.uint64)
                content = mix(grams(h, window)[where]) if len(where) else a
                order = np.lexsort((a, rows))
                a, rows, content = a[order], rows[order], content[order]
                begin = np.flatnonzero(_changes(a, rows)) if len(a) else np.zeros(0, np.int64)
                runs = np.add.reduceat(content, begin) if len(a) else a
                edges = pa.array(np.searchsorted(rows[begin], np.arange(n + 1)), pa.int32())
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(at, n), pa.array(np.diff(first)), pa.array(sha, pa.string()),
                     pa.array(_digest(h, first)), pa.array(_digest(h, first, True)),
                     pa.ListArray.from_arrays(edges, pa.array(a[begin].view(np.int64))),
                     pa.ListArray.from_arrays(edges, pa.array((runs >> np.uint64(58)).astype(np.int8)))], names=names)

    return docs.mapInArrow(
        lean(run), "doc_id long, n_words long, whole_sha256 string, d1 long, d2 long, anchors array<long>, runs array<byte>")


def _segments(window: int, combined: bool = False):
    """Segments of affected documents, equal ones of a slice as one: ``(shard, tokens, held)`` with every place that
    holds it, see ``_held``. ``combined``: ``(shard, windows, tokens, low, high)`` with the smallest and largest document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at, data, offsets in slices(b.column(1)):
                h, first = word_hashes(data, offsets)
                n = len(first) - 1
                where, rows = _inside(first, len(h), window)
                if not len(where):
                    continue
                a = anchors(h, window)[where]
                ids = b.column(0).slice(at, n).to_numpy(zero_copy_only=False)
                digest = np.where(b.column(4).slice(at, n).to_numpy(zero_copy_only=False), _digest(h, first), 0)
                listed = []
                for c in (2, 3):
                    lists = b.column(c).slice(at, n)
                    sizes = np.array(lists.value_lengths().fill_null(0))
                    flat = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
                    tag = mix(np.repeat(np.arange(n), sizes).astype(np.uint64) + np.uint64(1))
                    listed.append(np.isin(a ^ mix(rows.astype(np.uint64) + np.uint64(1)), flat ^ tag))
                plain, frequent = listed
                plain &= ~frequent
                new = _changes(a, rows, where - np.arange(len(where)))
                begin = np.flatnonzero(new)
                run_of = np.cumsum(new) - 1
                new |= (np.arange(len(a)) - begin[run_of]) % RUN == 0
                new[frequent] = True
                begin = np.flatnonzero(new)
                count = np.diff(np.append(begin, len(a)))
                use = (plain | frequent)[begin]
                begin, count = begin[use], count[use]
                short = np.ascontiguousarray(h).view(np.uint8).reshape(-1, 8)[:, :BYTES]
                raw = np.ascontiguousarray(short).tobytes()
                start = where[begin]
                tokens = [raw[s * BYTES:(s + c + window - 1) * BYTES] for s, c in zip(start.tolist(), count.tolist())]
                whole = grams(h, window)[start]
                shard = np.where(frequent[begin], whole, a[begin])
                if combined:
                    t = pa.table({"shard": shard.view(np.int64), "windows": count, "tokens": pa.array(tokens, pa.binary()), "doc_id": ids[rows[begin]]})
                    yield from t.group_by(["shard", "windows", "tokens"]).aggregate([("doc_id", "min"), ("doc_id", "max")]).rename_columns(
                        ["shard", "windows", "tokens", "low", "high"]).to_batches()
                    continue
                held = np.stack((ids[rows[begin]], digest[rows[begin]], start - first[rows[begin]]), 1)
                t = pa.table({"shard": shard.view(np.int64), "tokens": pa.array(tokens, pa.binary()), "at": np.arange(len(begin))})
                t = t.group_by(["shard", "tokens"], use_threads=False).aggregate([("at", "list")]).combine_chunks()
                for part in t.to_batches():
                    yield pa.RecordBatch.from_arrays([part.column("shard"), part.column("tokens"), _held(held, part.column("at_list"))], names=["shard", "tokens", "held"])

    return run


_SEGMENT = "shard long, tokens binary, held binary"
#: Places of windows that are unfolded at once.
PLACES = 1_000_000


def _held(held: np.ndarray, at: pa.ListArray) -> pa.Array:
    """Lists of rows ``(doc_id, d1, start)`` as bytes; ``d1`` is 0 where all texts of an id are equal."""
    size = held.shape[1] * 8
    raw = np.ascontiguousarray(held[at.flatten().to_numpy()]).astype("<i8")
    edge = np.concatenate(([0], np.cumsum(at.value_lengths().to_numpy()))) * size
    return pa.Array.from_buffers(pa.binary(), len(at), [None, pa.py_buffer(edge.astype(np.int32)), pa.py_buffer(raw)])


def _spots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``(doc_id, d1, at)``: places of windows that a smaller document has, from ``(held, first_docs)`` of segments."""
    for b in batches:
        raw, lists = b.column("held"), b.column("first_docs")
        sizes = np.array(raw.to_pylist(), object)
        flat = np.frombuffer(b"".join(sizes), "<i8").reshape(-1, 3)
        owner = np.repeat(np.arange(len(b)), [len(x) // 24 for x in sizes])
        firsts, count = lists.flatten().to_numpy(), lists.value_lengths().to_numpy()
        begin = np.cumsum(count) - count
        total, done = np.cumsum(count[owner]), 0
        while done < len(owner):
            end = max(done + 1, int(np.searchsorted(total, (total[done - 1] if done else 0) + PLACES, "right")))
            who, n = owner[done:end], count[owner[done:end]]
            entry = np.repeat(np.arange(done, end), n)
            i = np.arange(len(entry)) - np.repeat(np.cumsum(n) - n, n)
            hit = firsts[np.repeat(begin[who], n) + i] < flat[entry, 0]
            entry, place = entry[hit], (flat[entry, 2] + i)[hit]
            done = end
            if not len(entry):
                continue
            order = np.lexsort((place, flat[entry, 1], flat[entry, 0]))
            doc, d1, place = flat[entry, 0][order], flat[entry, 1][order], place[order]
            cut = np.flatnonzero(_changes(doc, d1))
            yield pa.RecordBatch.from_arrays(
                [pa.array(doc[cut]), pa.array(d1[cut]), pa.ListArray.from_arrays(pa.array(np.append(cut, len(doc)), pa.int32()), pa.array(place))],
                names=["doc_id", "d1", "at"])


def _index_shards(window: int, tokens_a_shard: int):
    """Smallest document of each window of each segment, for segments with a window of a smaller one."""

    def solve(rows: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(rows)
        count = t.column("windows").to_numpy()
        low, high = t.column("low").to_numpy(), t.column("high").to_numpy()
        size = count + window - 1
        wide = np.zeros((int(size.sum()), 8), np.uint8)
        wide[:, :BYTES] = np.frombuffer(b"".join(t.column("tokens").to_pylist()), np.uint8).reshape(-1, BYTES)
        names = np.unique(wide.view(np.uint64).ravel(), return_inverse=True)[1].astype(np.int64) + 1
        begin = np.concatenate(([0], np.cumsum(size + 1)))
        text = np.zeros(begin[-1], np.int64)
        owner = np.repeat(low, size + 1)
        place = np.arange(begin[-1]) - np.repeat(begin[:-1], size + 1)
        text[place < np.repeat(size, size + 1)] = names
        starts = np.flatnonzero(place < np.repeat(count, size + 1))
        first = earliest(text, owner, starts, window)
        edge = np.concatenate(([0], np.cumsum(count)))
        least = np.minimum.reduceat(first, edge[:-1])
        use = np.flatnonzero(least < high)
        keep = np.repeat(least < high, count)
        lists = pa.ListArray.from_arrays(
            pa.array(np.concatenate(([0], np.cumsum(count[use]))), pa.int32()), pa.array(first[keep]))
        pick = t.select(["s1", "s2"]).take(pa.array(use)).combine_chunks()
        return pa.RecordBatch.from_arrays(
            [pick.column("s1").combine_chunks(), pick.column("s2").combine_chunks(), lists], names=["s1", "s2", "first_docs"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, tokens, last = [], 0, None
        for b in batches:
            keys = b.column(0).to_numpy()
            sizes = b.column(1).to_numpy() + window
            cut = 0
            for k in range(len(b)):
                if tokens >= tokens_a_shard and keys[k] != last:  # a shard ends between anchors only
                    if k > cut:
                        held.append(b.slice(cut, k - cut))
                    yield solve(held)
                    held, tokens, cut = [], 0, k
                tokens += int(sizes[k])
                last = keys[k]
            if len(b) > cut:
                held.append(b.slice(cut))
        if held:
            yield solve(held)

    return run


def _bytes_between(begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """All places from each begin up to its end, in order."""
    size = end - begin
    edge = np.cumsum(size) - size
    return np.repeat(begin - edge, size) + np.arange(int(size.sum()))


def _removed(window: int, texts: pa.Array, at: pa.Array, copies: pa.Array | None = None):
    """``(first_row, (digest, removed words, kept words' sha256), remaining texts)`` a slice. ``at`` lists
    ``(d1, places)`` of the texts of the row's id, 0 standing for all; ``copies`` the digests of those that go whole."""
    for row, data, offsets in slices(texts):
        n = len(offsets) - 1
        starts, ends, first = spans(data, offsets)
        digest, word_row = _digest(word_hashes(data, offsets)[0], first), row_of(first)
        spots = at.slice(row, n)
        owner = np.repeat(np.arange(n), spots.value_lengths().fill_null(0).to_numpy())
        each = spots.flatten()  # one entry a text of the id
        lists, named = each.field("places"), each.field("d1").to_numpy()
        mine = (named == 0) | (named == digest[owner])
        size = lists.value_lengths().to_numpy()
        use = np.repeat(mine, size)
        place = first[np.repeat(owner, size)[use]] + lists.flatten().to_numpy()[use]
        step = np.zeros(len(starts) + 1, np.int64)
        np.add.at(step, place, 1)
        np.add.at(step, place + window, -1)
        gone = np.cumsum(step)[:-1] > 0
        if copies is not None:
            whole = copies.slice(row, n)
            owner = np.repeat(np.arange(n), whole.value_lengths().fill_null(0).to_numpy())
            hit = np.zeros(n, bool)
            hit[owner[whole.flatten().to_numpy() == digest[owner]]] = True
            gone |= hit[word_row]
        # the words that stay, each with one space behind it
        size = np.where(gone, 0, ends - starts + 1)
        edge = np.concatenate(([0], np.cumsum(size)))
        kept = np.full(edge[-1], 0x20, np.uint8)
        kept[_bytes_between(edge[:-1][~gone], edge[1:][~gone] - 1)] = data[_bytes_between(starts[~gone], ends[~gone])]
        raw, cut = kept.tobytes(), edge[first].tolist()
        sha = [hashlib.sha256(raw[i:max(i, j - 1)]).hexdigest() for i, j in zip(cut, cut[1:])]
        # the text without removed words and the white space behind them
        after = np.minimum(np.append(starts[1:], len(data)), offsets[1:][word_row])
        keep = np.ones(len(data), bool)
        keep[_bytes_between(starts[gone], after[gone])] = False
        edge = np.concatenate(([0], np.cumsum(keep)))[offsets]
        text = pa.Array.from_buffers(pa.large_string(), n, [
            None, pa.py_buffer(edge.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(data[keep]))]).cast(pa.string())
        lost = np.add.reduceat(np.append(gone, False).astype(np.int64), first[:-1]) * (np.diff(first) > 0)
        yield row, (digest, lost, sha), text


def _digested(window: int):
    """``(doc_id, d1, n_removed, kept_sha256)`` of rows ``(doc_id, text, at)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for row, (digest, lost, sha), text in _removed(window, b.column(1), b.column(2)):
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(row, len(text)), pa.array(digest), pa.array(lost), pa.array(sha, pa.string())],
                    names=["doc_id", "d1", "n_removed", "kept_sha256"])

    return run


def removals(docs: DataFrame, window: int, frequent: int, alike: int = ALIKE) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Every row's profile with whether it is a copy; the texts that may lose words; and for each id that does,
    ``(d1, places)`` of the windows to remove from each of its texts."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    full = materialise(profile(docs, window), "profile")
    own = full.drop("anchors", "runs")
    # copies of one text may be a large share of all rows: their class is dealt out over salts
    salts = F.lit(8)
    classes = own.where("doc_id is not null").groupBy("d1", "d2", "n_words").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where(
        "first < last").select("d1", "d2", "n_words", "first", F.explode(F.sequence(F.lit(0), salts - 1)).alias("salt"))
    own = materialise(own.withColumn("salt", F.pmod(F.xxhash64("doc_id"), salts).cast("int")).join(
        classes, ["d1", "d2", "n_words", "salt"], "left").withColumn(
        "copy", (F.col("doc_id") > F.col("first")) & (F.col("n_words") >= window)).select(
        "doc_id", "d1", "n_words", "whole_sha256", F.coalesce("copy", F.lit(False)).alias("copy")), "own")

    each = full.where("doc_id is not null").select("doc_id", F.explode(F.arrays_zip("anchors", "runs")).alias("a")).select(
        "doc_id", F.col("a.anchors").alias("anchor"), F.col("a.runs").alias("run"))
    # of 64 digests, few stay unseen only where very many different runs share the anchor
    repeated = each.groupBy("anchor").agg(F.count("*").alias("n"), F.bit_or(F.expr("shiftleft(1L, run)")).alias("seen")).where("n > 1").select(
        "anchor", ((F.col("n") > frequent) & (F.bit_count("seen") > alike)).alias("frequent"))
    wanted = each.select("doc_id", "anchor").join(repeated, "anchor").groupBy("doc_id").agg(
        F.collect_list("anchor").alias("anchors"), F.collect_list(F.when(F.col("frequent"), F.col("anchor"))).alias("frequent"))
    texts = own.groupBy("doc_id").agg(F.bool_and("copy").alias("copy"), (F.min("d1") < F.max("d1")).alias("several")).where("not copy").drop("copy")
    # written before the texts are dealt out, so shuffled anchors, profile and texts never lie on disk together
    wanted = materialise(wanted.join(texts, "doc_id"), "wanted")
    discard(full)
    affected = materialise(docs.join(wanted, "doc_id").select("doc_id", "text", "anchors", "frequent", "several"), "affected")
    discard(wanted)

    keys = (F.xxhash64(F.lit(1), "tokens", "shard").alias("s1"), F.xxhash64(F.lit(2), "shard", "tokens").alias("s2"))
    # a segment that many documents of a slice have is joined once, and unfolded to their places behind the join
    pieces = affected.mapInArrow(lean(_segments(window)), _SEGMENT).select("held", *keys)
    # combined in each slice, dealt out once by shard, and combined again where they meet
    distinct = affected.mapInArrow(lean(_segments(window, True)), "shard long, windows long, tokens binary, low long, high long").repartition(
        "shard").groupBy("shard", "windows", "tokens").agg(F.min("low").alias("low"), F.max("high").alias("high"))
    found = materialise(
        distinct.select("shard", "windows", "tokens", *keys, "low", "high").sortWithinPartitions("shard")
        .mapInArrow(lean(_index_shards(window, SHARD)), "s1 long, s2 long, first_docs array<long>"), "found")
    spots = pieces.join(found, ["s1", "s2"]).select("held", "first_docs").mapInArrow(lean(_spots), "doc_id long, d1 long, at array<long>").groupBy("doc_id", "d1").agg(F.flatten(F.collect_set("at")).alias("places")).groupBy("doc_id").agg(
        F.collect_list(F.struct("d1", "places")).alias("at"))
    return own, affected.select("doc_id", "text"), spots


def remove_repeats(docs: DataFrame, window: int = WINDOW, frequent: int = FREQUENT) -> DataFrame:
    """``(doc_id, n_words, n_removed, kept_sha256)`` of every row of ``docs(doc_id, text)``."""
    own, affected, spots = removals(docs, window, frequent)
    # equal texts of one id lose the same words, so each of its texts has one entry
    changed = affected.join(spots, "doc_id").mapInArrow(
        lean(_digested(window)), "doc_id long, d1 long, n_removed long, kept_sha256 string").groupBy("doc_id", "d1").agg(
        F.max("n_removed").alias("n_removed"), F.max("kept_sha256").alias("kept_sha256"))
    return own.join(changed, ["doc_id", "d1"], "left").select(
        "doc_id", "n_words",
        F.when(F.col("copy"), F.col("n_words")).otherwise(F.coalesce("n_removed", F.lit(0).cast("long"))).alias("n_removed"),
        F.when(F.col("copy"), F.lit(_EMPTY)).otherwise(F.coalesce("kept_sha256", "whole_sha256")).alias("kept_sha256"))


def cleaned(docs: DataFrame, window: int = WINDOW, frequent: int = FREQUENT) -> DataFrame:
    """``docs`` with the texts that remain; all columns and rows stay, ``n_chars`` follows the text."""
    own, _, spots = removals(docs, window, frequent)
    copies = own.where("copy").groupBy("doc_id").agg(F.collect_set("d1").alias("_copies"))
    state = spots.withColumnRenamed("at", "_at").join(copies, "doc_id", "full").withColumnRenamed("doc_id", "_id")
    columns, at = docs.columns, docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            concerned = pyarrow.compute.or_(b.column("_at").is_valid(), b.column("_copies").is_valid())
            plain = pyarrow.compute.invert(concerned)
            if plain.true_count:
                yield b.filter(plain).select(columns)
            some = b.filter(concerned)
            for row, _, text in _removed(window, some.column("text"), some.column("_at"), some.column("_copies")):
                out = some.slice(row, len(text)).select(columns)
                yield out.set_column(at, out.schema.field(at), text)

    out = docs.join(state, docs["doc_id"].cast("long") == state["_id"], "left").drop("_id").mapInArrow(lean(run), docs.schema)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast(docs.schema["n_chars"].dataType))
    return out.select(*columns)
