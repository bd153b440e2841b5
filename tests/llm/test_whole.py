"""Operators on the whole job: every link, every text, every part of a page."""

import hashlib

import numpy as np

from fuzzyplace.llm import bpe, html_blocks, langid, mpeg_audio, ngram_join, pii, warc
from tests.llm.test_tables import brute_sets, near_copies


def test_every_link_is_counted(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK_WEIGHT", 1500)  # many blocks
    base = [f"w{i}" for i in range(120)]
    family = [" ".join(base[:k] + [f"new{k}"] + base[k + 1 :]) for k in range(0, 120, 6)]
    texts = near_copies() + family + family[:3] + ["", None]
    sets = brute_sets(texts)
    near = lambda a, b: bool(a and b) and 100 * len(a & b) >= 80 * len(a | b)
    want = {(i, j) for i in range(len(texts)) for j in range(i) if near(sets[i], sets[j])}
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    counts = {r["doc_id"]: r["n_links"] for r in ngram_join.link_counts(frame).collect()}
    assert counts == {i: sum(i in p for p in want) for i in range(len(texts))}
    pairs, members = ngram_join.all_links(frame)
    pairs, held = {(r["a"], r["b"]) for r in pairs.collect()}, {r["doc_id"]: r["class"] for r in members.collect()}
    assert all(a < b for a, b in pairs)
    alike = lambda i, j: held[i] == held[j] or (min(held[i], held[j]), max(held[i], held[j])) in pairs
    assert {(i, j) for i in held for j in held if j < i and alike(i, j)} == want


def test_texts_that_look_like_a_closing_tag():
    for n in (1, 2, 5):
        for text in (b"y" * 192 * (n - 1) + b"x" * 89 + b"TAG", b"TAG " * 48 * n, b"y" * 192 * (n - 1) + b"x" * 89 + b"TAG" + b"z" * 100):
            data = mpeg_audio.store(payload := mpeg_audio.pad(text))
            s = mpeg_audio.read_stream(data)
            assert mpeg_audio.payload_of(data, s) == payload and s.frames == len(payload) // 192 and s.skipped == 0
            tagged = mpeg_audio.read_stream(data + b"TAG" + bytes(125))
            assert tagged.frames == s.frames and tagged.tag_bytes == 138 and tagged.skipped == 0
    cut = mpeg_audio.read_stream(mpeg_audio.store(bytes(384))[:-100] + b"TAG" + bytes(125))
    assert (cut.frames, cut.tag_bytes, cut.skipped) == (1, 138, 140)


def test_no_text_is_lost_before_the_labeller():
    texts = lambda p: [b.text for b in html_blocks.blocks_of(p)]
    assert texts("<html><head><title>T</title><p>Article one.<p>Two.") == ["Article one.", "Two."]
    assert texts("<head><meta charset=x><link href=y><style>z</style>Bare words<p>a") == ["Bare words", "a"]
    assert texts("<head><script>x</script></head><body><p>a</body>") == ["a"]
    assert all("head" not in b.path for b in html_blocks.blocks_of("<head><title>T</title><p>a<p>b"))
    assert texts("<p>so <math><mi>E</mi><mo>=</mo><mi>m</mi></math> holds<p>b") == ["so E=m holds", "b"]
    assert texts("<p>a <svg><path d='x'/><text>label</text></svg> b</p><noscript><p>c</p></noscript><object>d</object><canvas>e</canvas>") == ["a label b", "c", "de"]
    for tag in ("noscript", "math", "svg", "iframe", "object", "canvas", "select"):
        assert texts(f"<p>a</p><{tag}><p>b</p><p>c") == ["a", "b", "c"]


def test_repeated_pages_have_records_of_their_own(spark):
    long = "q" * 40_000
    pages = spark.createDataFrame([(1, "a", long), (1, "a", long), (1, "b", "x"), (2, "c", "y"), (None, "d", "z" * 70_000), (None, None, None)], "page_id long, url string, html string")
    rows = warc.digest(pages).collect()
    assert len(rows) == 6 and all(r["complete"] for r in rows)
    assert sorted((r["page_id"] or 0, r["payload_bytes"], r["record_type"], r["refers_to"] or 0) for r in rows) == [
        (0, 0, "response", 0), (0, 70_000, "response", 0), (1, 1, "response", 0), (1, 40_000, "response", 0), (1, 40_000, "revisit", 1), (2, 1, "response", 0)]


def test_archives_are_read_piece_by_piece():
    import gzip

    whole = b"".join(r for i in range(40) for r in warc.records_of(i, i, "u", b"t" * (i * 997), hashlib.sha1(b"t" * (i * 997)).digest(), 5000))
    files = gzip.compress(whole[:70_001]) + gzip.compress(whole[70_001:])
    want = list(warc.parse_records([whole]))
    assert list(warc.parse_records(warc.unpacked(files))) == want == list(warc.parse_records(whole[i : i + 37] for i in range(0, len(whole), 37)))
    broken = whole.replace(b"Content-Length: 5000", b"Content-Length: 4999", 1)
    assert len(list(warc.parse_records([b"WARC/1.0\r\nno end" + broken]))) == len(want) - 1
    assert list(warc.parse_records(warc.unpacked(b"no gzip"))) == [] and list(warc.parse_records([])) == []


def test_parsing_is_linear():
    import time

    for piece in ("<a ", "<div>x", '<p t="', "<b>", "</i>", "<select>", "<!", "<a x='>", "<p>", "<head>x", "<i><p><b>", "<a id= ", "<", "< ", "<div><b></i>"):
        start = time.perf_counter()
        html_blocks.blocks_of(piece * (300_000 // len(piece)))
        html_blocks.blocks_of(piece * (300_000 // len(piece)) + ">\"'</p>")
        assert time.perf_counter() - start < 4, piece
    start = time.perf_counter()
    html_blocks.blocks_of("<b>" * 60_000 + "</i><p>x" * 60_000)
    html_blocks.blocks_of("<div>" * 60_000 + "</b></p><b>" * 60_000)
    assert time.perf_counter() - start < 4


def test_tags_hold_quoted_marks():
    texts = lambda p: [b.text for b in html_blocks.blocks_of(p)]
    assert texts('<p title="a > b" class=\'x>y\'>one</p>two') == ["one", "two"]
    assert texts('<p title="a>one<p>two') == ["one", "two"] and texts("1 < 2 <3 <p>x</p <") == ["1 < 2 <3", "x"]
    assert texts("<p>a<!-- <p>b --><?x <p>c</p><![CDATA[d]]>e") == ["ac", "e"]
    assert [list(b.path) for b in html_blocks.blocks_of('<div class="a b"><p>x</p></div>y')] == [["div", ".a", ".b", "p"], []]


def test_numbers_of_any_form_are_no_letters(spark):
    docs = spark.createDataFrame([(str(i), t, l) for i, (t, l) in enumerate([("the cat and the dog", "en"), ("der hund und die katze", "de")] * 20 + [("²", "en"), ("½ ½", None), ("①", "de"), ("12", "en"), (None, "en")])], "doc_id string, text string, lang string")
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify(docs).collect()}
    assert [got[str(i)] for i in range(40, 45)] == [("und", 0.0)] * 5 and {got[str(i)][0] for i in range(40)} == {"en", "de"}
    assert langid.keep_identified(docs).count() == 40


def test_ids_of_any_type(spark):
    docs = spark.createDataFrame([("a", "mail x@y.org"), (None, None), ("a", "")], "doc_id string, text string")
    for fn in (pii.digest, bpe.round_trip, mpeg_audio.digest):
        assert sorted(r["doc_id"] or "" for r in fn(docs).collect()) == ["", "a", "a"]
    pages = docs.selectExpr("doc_id as page_id", "'u' as url", "text as html")
    assert sorted(r["page_id"] or "" for r in html_blocks.extract(pages).collect()) == ["", "a", "a"]


def test_filters_are_intersected_and_lose_nothing(monkeypatch):
    rng = np.random.default_rng(4)
    sets = []
    for size in (3, 40, 41, 200, 230):
        base = np.unique(rng.integers(0, 2**63, size * 2, dtype=np.uint64) * np.uint64(2))
        common = np.unique(rng.integers(0, 2**63, size, dtype=np.uint64))
        for _ in range(12):
            sets.append(np.unique(np.r_[rng.permutation(base)[: int(size * rng.uniform(1.7, 1.95))], common[: size // 3]]))
            sets.append(np.unique(np.r_[base[: int(size * 1.9) - rng.integers(0, size // 3)], common]))
    sets += [np.unique(rng.integers(0, 2**63, 100, dtype=np.uint64)) for _ in range(20)]
    link = lambda x, y: 100 * len(set(x) & set(y)) >= 80 * len(set(x) | set(y))
    counted = []
    whole = ngram_join.shared_counts
    monkeypatch.setattr(ngram_join, "shared_counts", lambda a, b: counted.append((a, b)) or whole(a, b))
    for sides in (np.zeros(len(sets), int), np.arange(len(sets)) // 2 % 2, rng.permutation(np.arange(len(sets)) % 2)):
        left, right, hit = ngram_join.block_hits(sides, sets)
        want = [[i != j and link(sets[i], sets[j]) for j in right] for i in left]
        assert hit.tolist() == want and hit.any()
        assert all(ngram_join.linked(sets[i], sets[j]) == want[x][y] for x, i in enumerate(left[:20]) for y, j in enumerate(right) if i != j)
        verified, met = counted[-1], counted[0]
        assert len(counted) == 4 and len(verified[0]) < len(left)  # three orders, then whole sets of fewer classes
        counted.clear()
    far = [np.unique(rng.integers(0, 2**63, 100, dtype=np.uint64)) for _ in range(30)]
    ngram_join.block_hits(np.zeros(30, int), far)
    assert len(counted) == 1  # the first filter leaves no candidate


def test_one_row_of_each_component_stays(spark):
    text = " ".join(f"w{i}" for i in range(30))
    rows = [(1, text, "b"), (1, text, "a"), (2, text, "c"), (3, "other words of another text", "d"), (None, text, "e"), (4, None, "f"), (4, "", "g"), (3, None, "h")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, rows string")
    kept = sorted(((r["doc_id"] or 0, r["text"] or "", r["rows"]) for r in ngram_join.keep_one(docs).collect()))
    assert kept == [(0, text, "e"), (1, text, "a"), (3, "", "h"), (4, "", "f")]
    assert ngram_join.keep_one(docs.limit(0)).count() == 0
