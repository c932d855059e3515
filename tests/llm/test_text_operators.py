"""Text operators against brute force, with odd input: nulls, empty texts, repeated rows, clashing columns, empty tables."""

import hashlib
import random
import re
import zlib

import numpy as np
from motif_engine import _tokenizer_assets
import pyarrow as pa
import pytest

from motif_engine.llm import bpe, html_text, license_scan, minhash, packing, substring

SHAPE = "doc_id long, text string, n_words long, band string, family string"
VOCABULARY = [f"w{i}" for i in range(3000)]


def _passages():
    rng = random.Random(7)
    draw = lambda n: [rng.choice(VOCABULARY) for _ in range(n)]
    shared, rows = draw(60), []
    for i in range(60):
        words = draw(rng.randint(1, 120))
        if i % 5 == 0:
            words[3:3] = shared[:rng.randint(10, 60)]
        rows.append(" ".join(words))
    for i in range(30):  # near copies with a few words changed, and exact ones
        words = rows[i % 7].split(" ")
        for _ in range(i % 3):
            words[rng.randrange(len(words))] = "changed"
        rows.append(" ".join(words))
    rows += ["", None, "  \n\t ", "Mixed Case Words", "mixed case words", "one", "one", "a b", "same " * 40, "x " + "long " * 30_000, rows[0].replace(" ", "\n ")]
    order = list(range(len(rows)))
    rng.shuffle(order)
    return list(zip(order, rows))


def _frame(spark, rows):
    return spark.createDataFrame([(d, t, 1, "x", "y") for d, t in rows], SHAPE).repartition(3)


def _words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def _components(links, nodes):
    root = {n: n for n in nodes}
    changed = True
    while changed:
        changed = False
        for a, b in links:
            low = min(root[a], root[b])
            changed |= root[a] != low or root[b] != low
            root[a] = root[b] = low
    return root


@pytest.mark.parametrize("width,percent", [(3, 85), (5, 80)])
def test_near_duplicates(spark, width, percent):
    rows = _passages()
    sets = {}
    for d, t in rows:
        w = _words((t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))
        sets[d] = {tuple(w[i:i + width]) for i in range(max(1, len(w) - width + 1))} if w else set()
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and sets[b]
             and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    root = _components(links, sets)
    found = minhash.near_duplicates(_frame(spark, rows), width, percent).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in found) == sorted(
        (d, len(s), root[d], root[d] == d) for d, s in sets.items())


def test_near_duplicates_in_split_families_and_without_rows(spark):
    rng = random.Random(3)
    base = [rng.choice(VOCABULARY) for _ in range(150)]
    rows = []
    for i in range(60):
        words = list(base)
        words[i] = "changed"
        rows.append((i, " ".join(words)))
    found = minhash.near_duplicates(_frame(spark, rows), cap=20_000).collect()
    assert {r.component_id for r in found} == {0} and sum(r.kept for r in found) == 1
    assert minhash.near_duplicates(_frame(spark, rows).limit(0)).count() == 0


def test_near_duplicates_keep_rows_without_an_id(spark):
    found = minhash.near_duplicates(_frame(spark, [(None, "a b c d"), (4, "a b c d"), (4, "a b c d"), (9, "a b c d")])).collect()
    assert sorted((r.doc_id or -1, r.component_id or -1, r.kept) for r in found) == [(-1, -1, True), (4, 4, True), (4, 4, True), (9, 4, False)]


def _repeats(rows, window=13):
    """Brute force: ``(doc_id, words, removed, sha of the kept words)`` a row; rows of one id have a text each."""
    starts = {}
    for d, t in rows:
        w = _words(t)
        for i in range(len(w) - window + 1):
            key = tuple(w[i:i + window])
            starts[key] = min(starts.get(key, d), d)
    want = []
    for d, t in rows:
        w, gone = _words(t), set()
        for i in range(len(w) - window + 1):
            if starts[tuple(w[i:i + window])] < d:
                gone.update(range(i, i + window))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        want.append((d, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(want)


def _check_repeats(spark, rows, frequent=1000):
    docs, want = _frame(spark, rows), _repeats(rows)
    assert sorted(tuple(r) for r in substring.remove_repeats(docs, frequent=frequent).collect()) == want
    left = substring.cleaned(docs, frequent=frequent).collect()
    sha = lambda t: hashlib.sha256(" ".join(_words(t)).encode()).hexdigest()
    assert sorted((r.doc_id, sha(r.text)) for r in left) == sorted((d, h) for d, _, _, h in want)
    assert all((r.n_words, r.band, r.family) == (1, "x", "y") for r in left)


def test_repeats(spark):
    rows = _passages()
    _check_repeats(spark, rows)
    docs = _frame(spark, rows)
    assert substring.cleaned(docs).columns == docs.columns
    assert substring.remove_repeats(docs.limit(0)).count() == 0


def test_repeats_with_repeated_ids(spark):
    rng = random.Random(8)
    draw = lambda n: " ".join(rng.choice(VOCABULARY) for _ in range(n))
    a, b, c = draw(30), draw(30), draw(20)
    _check_repeats(spark, [(1, a), (5, b), (5, f"{c} {a}"), (7, f"{a} tail"), (7, b), (5, a), (7, c), (7, c), (2, None)])


def test_a_row_without_an_id_takes_no_part(spark):
    text = " ".join(VOCABULARY[:20])
    found = substring.remove_repeats(_frame(spark, [(None, text), (3, text), (None, text)])).collect()
    assert sorted((r.doc_id or 0, r.n_words, r.n_removed) for r in found) == [(0, 20, 0), (0, 20, 0), (3, 20, 0)]


@pytest.mark.parametrize("frequent,alike", [(5, 0), (5, 3), (5, 64), (1000, 56)])
def test_repeats_under_a_frequent_anchor(spark, monkeypatch, frequent, alike):
    monkeypatch.setattr(substring.removals, "__defaults__", (alike,))
    shared = VOCABULARY[:40]
    rows = [(i, " ".join([VOCABULARY[100 + i], *shared[i % 3:40 - i % 5], VOCABULARY[200 + i]])) for i in range(20)]
    _check_repeats(spark, rows + [(50 + i, " ".join(shared)) for i in range(10)], frequent)


def test_a_passage_of_many_documents_is_joined_once_a_slice():
    passage = " ".join(f"w{i}" for i in range(20))
    docs = [f"own{d} {passage} end{d}" for d in range(50)]
    h = [substring.word_hashes(*(lambda t: (np.frombuffer(t, np.uint8), np.array([0, len(t)])))(x.encode()))[0] for x in docs]
    shared = sorted(set.intersection(*({int(a) for a in substring.anchors(x)} for x in h)))
    lists = pa.array([np.array(shared, np.uint64).view(np.int64).tolist()] * 50, pa.list_(pa.int64()))
    none = pa.array([[]] * 50, pa.list_(pa.int64()))
    batch = pa.RecordBatch.from_arrays([pa.array(range(50)), pa.array(docs), none, lists, pa.array([False] * 50)], names=["doc_id", "text", "anchors", "frequent", "several"])
    found = pa.Table.from_batches(substring._segments(13)(iter([batch])))
    places = [np.frombuffer(x, "<i8").reshape(-1, 3) for x in found.column("held").to_pylist()]
    most = max(places, key=len)
    assert sorted(most[:, 0].tolist()) == list(range(50))  # one row for all documents of the slice
    spots = pa.Table.from_batches(substring._spots(iter([pa.RecordBatch.from_arrays([pa.array([most.tobytes()]), pa.array([[0]])], names=["held", "first_docs"])])))
    assert spots.column("doc_id").to_pylist() == list(range(1, 50))
    assert spots.column("at").to_pylist() == [[int(most[0, 2])]] * 49


def test_licenses(spark):
    rows = [(1, "The MIT License. See also mit-license, MIT  license"), (2, "gnu General Public License and apache LICENSE"), (3, None), (4, ""),
            (5, "mit"), (6, "permitted mit é license"), (7, "the mit license " * 5000), (7, "the mit license"),
            (8, "Redistribution and use in source and binary forms, with or without modification, are permitted"),
            (9, "under the GNU Lesser General Public License"), (10, "plain prose about nothing at all")]
    labels = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
    want = []
    for d, t in rows:
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        places = [(i, v) for k, v in labels.items() for i in range(len(w)) if w[i:i + len(k.split())] == k.split()]
        at = [i for i, _ in places]
        want.append((d, len(w), len(places), min(at, default=None), max(at, default=None), ",".join(sorted({v for _, v in places}))))
    got = license_scan.scan(_frame(spark, rows)).collect()
    key = lambda r: str(tuple(r))
    assert sorted((tuple(r)[:6] for r in got), key=key) == sorted(want, key=key)
    all_labels = {r.doc_id: r.labels for r in got}
    assert all_labels[8] == "bsd" and "lgpl" in all_labels[9] and all_labels[10] == ""
    assert all(0 <= r.score <= 1 and set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) for r in got)
    assert license_scan.scan(_frame(spark, rows).limit(0)).count() == 0


def _chain(text, template, slack=8):
    """Brute force: most pairs of the template that follow each other in order, begun within its length and the slack."""
    w, t = re.findall(r"[0-9a-z]+", text.lower()), template.split()
    hits = [(i, p) for i in range(len(w) - 1) for p in range(len(t) - 1) if w[i:i + 2] == t[p:p + 2]]
    top = 0
    for k, (start, _) in enumerate(hits):
        best = {}
        for at, p in hits[k:]:
            if at - start < len(t) - 1 + slack:
                best[p] = max(best.get(p, 0), 1 + max((n for q, n in best.items() if q < p), default=0))
        top = max([top, *best.values()])
    return top / (len(t) - 1)


def test_license_spans_are_verified(spark):
    template = "licensed under the apache license version 2 0"
    rows = [(1, "licensed under foo bar license version license version license version a b license version x version 2 0"),
            (2, "Licensed under the Apache License, Version 2.0."), (3, "licensed under the new apache license version 2 0"),
            (4, "version 2 0 " * 5 + "apache license version the apache under the licensed under"),  # all pairs, in another order
            (5, "licensed under the apache " + "word " * 30 + "license version 2 0 apache license version 2 0"),
            (6, "licensed under the apache license"), (7, "license version " * 4000), (8, None)]
    got = {r.doc_id: r for r in license_scan.scan(_frame(spark, rows), templates=[("apache2", template)]).collect()}
    assert {d for d, r in got.items() if "apache2" in r.labels} == {d for d, t in rows if t and _chain(t, template) >= 0.8} == {2, 3}
    assert got[2].score == 1 and got[8].score == 0


ODD = ["", None, " ", "  two  spaces ", "a\n\n b", "it's we'll", "éè \U0001f600 中文", "x" * 5000, "tab\tand nbsp   em",
       "<|endoftext|> a <|endoftext|>", "word " * 30_000, "12 345 6,7", " lead", "trail "]


def test_packing(spark):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    rows = list(enumerate(ODD)) + [(100 + i, text) for i, (_, text) in enumerate(_passages())]
    ids = {d: np.array(t.encode(x or "", add_special_tokens=False).ids + [0], "<u4") for d, x in rows}
    got = packing.pack(_frame(spark, rows), path, open_windows=4, fan_in=2).collect()
    by_doc, by_sequence = {}, {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append(r)
        part = ids[r.doc_id][r.start:r.start + r.length]
        assert r.ids_crc32 == zlib.crc32(part.tobytes()) and r.doc_tokens == len(ids[r.doc_id])
    assert by_doc.keys() == ids.keys()
    for d, pieces in by_doc.items():
        at = 0
        for r in sorted(pieces, key=lambda r: r.start):
            assert r.start == at and r.length > 0
            at += r.length
        assert at == len(ids[d])
    for pieces in by_sequence.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 1024 and at & (at - 1) == 0  # nothing is padded
    assert packing.pack(_frame(spark, rows).limit(0), path).count() == 0


def test_ids_are_those_of_whole_texts():
    from tokenizers import Tokenizer

    path, rng = _tokenizer_assets.path("byte_bpe_50k.json"), random.Random(3)
    parts = ["a", "B", "\u00e9", "\u4e2d", "\u306e", "\u2003", "\u00a0", "\u3000", "\x85", " ", " ", "  ", "\n", "\t", "\r\n", "<|endoftext|>", "'s", "1", "!", "###", "\x1c", "\x00"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 40))) for _ in range(4000)]
    library, own = Tokenizer.from_file(path), packing.Ids(path)
    got = [ids[i:j].tolist() for _ in range(2) for _, ids, first in own.many(pa.array([*texts, None]), 7) for i, j in zip(first, first[1:])]
    assert got == 2 * ([library.encode(t, add_special_tokens=False).ids + [7] for t in texts] + [[7]])


def test_packing_of_null_and_repeated_ids(spark):
    rows = [(None, "a b"), (None, None), (4, "c"), (4, "c"), (4, None)]
    got = packing.pack(_frame(spark, rows), _tokenizer_assets.path("byte_bpe_50k.json")).collect()
    assert sorted((r.doc_id or 0, r.doc_tokens) for r in got if not r.start) == [(0, 1), (0, 3), (4, 1), (4, 2), (4, 2)]
    assert sum(r.length for r in got) == 9


def test_round_trip(spark, monkeypatch):
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    enc = bpe.encoding(path, _tokenizer_assets.PATTERN)
    rows = list(enumerate(ODD)) + [(3, "repeated id")]
    want = []
    for d, x in rows:
        own = enc.encode_ordinary(x or "")
        want.append((d, len(own), hashlib.sha256(" ".join(map(str, own)).encode()).hexdigest(), hashlib.sha256((x or "").encode()).hexdigest()))
    docs = _frame(spark, rows)
    assert sorted(tuple(r) for r in bpe.round_trip(docs, path, _tokenizer_assets.PATTERN).collect()) == sorted(want)
    monkeypatch.setattr(bpe, "LONG", 7)
    for x in filter(None, ODD):
        assert bpe.encode(enc, x[:3000]) == enc.encode_ordinary(x[:3000])
        assert "".join(bpe.pieces(x, 7)) == x
    back = bpe.decode_table(bpe.encode_table(docs, path, _tokenizer_assets.PATTERN), path, _tokenizer_assets.PATTERN)
    assert sorted((r.doc_id, bytes(r.bytes)) for r in back.collect()) == sorted((d, (x or "").encode()) for d, x in rows)
    assert bpe.round_trip(docs.limit(0), path, _tokenizer_assets.PATTERN).count() == 0


PAGE = """<html><head><title>t</title><style>p {}</style></head><body><nav><a href="/">Home</a></nav><header class="site">Site</header>
<div class="cookie-notice">We use cookies</div><main><article><h1>Heading &amp; more</h1><p>First  paragraph with\nenough words
to read &lt;here&gt;.</p><p>Second <b>paragraph</b>, of the same length and so on.</p><script>var a = "<p>no</p>";</script></article></main>
<aside>Other stories</aside><section class="comments"><p>A comment by a reader</p></section><footer>Copyright</footer></body></html>"""


def test_main_text(spark):
    want = "Heading & more\n\nFirst paragraph with enough words to read <here>.\n\nSecond paragraph, of the same length and so on."
    rows = [(1, "u", PAGE, "a"), (2, "u", None, "b"), (3, None, "", "c"), (4, "u", "<html><body></body></html>", "d"), (1, "u", PAGE, "a"),
            (5, "u", "<p>" + "word " * 40_000 + "</p>", "e"), (6, "u", "<div><div", "f")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = sorted(((r.page_id, r.text, r.n_chars) for r in html_text.extract(pages).collect()))
    assert got[:2] == [(1, want, len(want))] * 2
    assert [t for p, t, _ in got if p in (2, 3, 4)] == ["", "", ""]
    assert [n for p, _, n in got if p == 5] == [40_000 * 5 - 1]
    assert html_text.extract(pages.limit(0)).count() == 0


_A, _B = "First paragraph with enough words to read, and some more of them.", "Second paragraph, of the same length and so on, up to its end."
_BODY = f"<h1>Title</h1><p>{_A}</p><p>{_B}</p>"
_TEXT = f"Title\n\n{_A}\n\n{_B}"


@pytest.mark.parametrize("page", [
    "<article>{}</article>",
    "<video-player src=x></video-player><svg-icon></svg-icon><article>{}</article>",  # names that only begin like a dropped element
    "<svg/><object data='x'/><article>{}</article>",
    "<script src='x'/><article>{}</article><script>var a = '<p>no</p>';</script>",
    "<script>if (a<b) x = '<!--';</script><article>{}</article>",
    "<a title=it's></a><img alt=\"x><article>{}</article>",
    "<img alt='a > b'><article>{}</article><a title=\"it's\" href='/'></a>",
    "<form id=aspnet><nav><a href=/>Home</a></nav><input name=q><article>{}</article></form>",
    "<div class='page comments-open'><article>{}</article><div class='comments'><p>A reader's view</p></div></div>",
    "<p class=cookie-bar>We use cookies.</p><div class='ad slot-3'>Buy</div><article>{}</article><div id=related-links><a href=/>x</a></div>",
    "<article>{}<div class=share-buttons>Share</div><script>x</script><style>p {{}}</style></article>",
    "<ul class=menu><li>One<li>Two</ul><main>{}</main><footer>Legal</footer>",
    "<math><mi>x</mi></math><select><option>a<option>b</select><textarea><p>no</p></textarea><article>{}</article>",
])
def test_main_text_of_odd_pages(page):
    assert html_text.main_text(f"<html><body>{page.format(_BODY)}</body></html>") == _TEXT


def test_names_inside_an_article_drop_only_what_stands_beside_it():
    page = (f"<article><h1 id=search>Title</h1><p class=notice>{_A}</p><div class=ad-free-text><p>{_B}</p></div>"
            f"<h2 id=related-work>Work</h2><p>{_A}</p><div class=ad><p>Buy this</p></div><p class=ad>Buy</p></article>")
    assert html_text.main_text(page) == f"Title\n\n{_A}\n\n{_B}\n\nWork\n\n{_A}"


def test_a_form_around_plain_paragraphs_stays():
    assert html_text.main_text(f"<body><form><p>{_A}</p><p>{_B}</p><input></form></body>") == f"{_A}\n\n{_B}"
    assert html_text.main_text(f"<body><p>{_A}</p><p>{_B}</p><form><p>Your name</p><input></form></body>") == f"{_A}\n\n{_B}"


def test_density_prefers_running_text_without_any_names():
    links = "".join(f"<li><a href=/{i}>Some link text number {i}</a></li>" for i in range(40))
    page = f"<body><div><ul>{links}</ul></div><div><div><p>{_A}</p><p>{_B}</p><p>{_A}</p></div></div><div><ul>{links}</ul></div></body>"
    assert html_text.main_text(page) == f"{_A}\n\n{_B}\n\n{_A}"


def test_main_text_of_generated_pages_against_their_parts():
    import html

    rng = random.Random(4)
    words = lambda n: " ".join(rng.choice(["stone", "river", "caf\u00e9", "a&b", "x<y", "\u4e2d\u6587", "it's"]) for _ in range(n))
    for _ in range(200):
        parts = [words(rng.randint(8, 60)) for _ in range(rng.randint(2, 9))]
        title = words(4)
        body = "".join(f"<p>{html.escape(x)}" + rng.choice(["</p>", "", "<br></p>\n"]) for x in parts)
        menu = "".join(f"<li><a href='/{i}'>{html.escape(words(2))}</a>" for i in range(rng.randint(0, 12)))
        page = (f"<html><head><title>{words(3)}</title><style>p{{}}</style></head><body><nav><ul>{menu}</ul></nav><div class='{rng.choice(['ad', 'sidebar', 'cookie-notice'])}'>"
                f"{html.escape(words(9))}</div><article><h1>{html.escape(title)}</h1>{body}</article><footer>{html.escape(words(6))}</footer></body></html>")
        assert html_text.main_text(page) == "\n\n".join([title, *parts])


def test_the_profile_is_gone_before_texts_are_dealt_out(spark, monkeypatch):
    steps, write, drop = [], substring.materialise, substring.discard
    monkeypatch.setattr(substring, "materialise", lambda df, tag: (steps.append(tag), write(df, tag))[1])
    monkeypatch.setattr(substring, "discard", lambda df: (steps.append("discard"), drop(df))[1])
    assert substring.remove_repeats(_frame(spark, _passages())).where("n_removed > 0").count()
    assert steps.index("wanted") < steps.index("discard") < steps.index("affected")
