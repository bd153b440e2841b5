"""Operators on whole tables: packing, archives, joins, search, pages, and the pipeline."""

import base64
import hashlib
import html
import itertools
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from fuzzyplace.llm import components, html_blocks, ngram_join, packing, topk, warc

SF = "/root/testdata/sf0.001"


def test_boundaries_are_optimal():
    rng = random.Random(3)
    cost = lambda ls, cs, bounds: sum(c * (min(x for x in bounds if x >= n) - n) for n, c in zip(ls, cs, strict=True))
    for _ in range(600):
        ls = sorted(rng.sample(range(1, 60), rng.randint(1, 8)))
        cs, k = [rng.randint(1, 9) for _ in ls], rng.randint(1, 4)
        got = packing.optimal_boundaries(ls, cs, k)
        best = min(cost(ls, cs, [*c, ls[-1]]) for r in range(k) for c in itertools.combinations(ls[:-1], min(r, len(ls) - 1)))
        assert len(got) <= k and cost(ls, cs, got) == best


def test_batches_keep_the_budget(spark):
    texts = [None, "", "a", "a"] + ["x" * (i * 37 % 900) for i in range(400)] + ["y" * 5000]
    docs = spark.createDataFrame([(i // 2, t, 7) for i, t in enumerate(texts)], "doc_id long, text string, bucket int")
    rows = packing.pack(docs, budget=2048, buckets=5).collect()
    assert len(rows) == len(texts) and sorted(r["n_tokens"] for r in rows) == sorted(len(t or "") + 1 for t in texts)
    groups: dict = {}
    for r in rows:
        assert r["n_tokens"] <= r["bucket_len"]
        groups.setdefault((r["bucket"], r["batch"]), []).append(r)
    for (bucket, _), held in groups.items():
        assert sorted(r["slot"] for r in held) == list(range(len(held)))
        assert bucket == -1 and len(held) == 1 or len(held) * held[0]["bucket_len"] <= 2048
    for bucket in {b for b, _ in groups if b >= 0}:
        sizes = [len(v) for (b, _), v in groups.items() if b == bucket]
        assert sum(s < max(sizes) for s in sizes) <= 1  # all full but the last
    assert packing.pack(docs.limit(0)).count() == 0 and packing.padding(packing.pack(docs)).count() >= 1


def test_archives_round_trip(spark, tmp_path):
    pages = [(1, "http://a", "same"), (2, "http://b", "same"), (3, None, None), (4, "x\r\ny", ""), (5, "http://c", "é" * 9000 + "\r\n\r\nWARC/1.1\r\n"), (6, "u", "z" * 40_000)]
    frame = spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("id", F.lit(3))
    got = {r["page_id"]: r for r in warc.digest(frame).collect()}
    assert len(got) == 6
    last = {}
    for i, _, h in pages:
        last[h or ""] = max(last.get(h or "", 0), i)
    for i, _, h in pages:
        raw = (h or "").encode()
        r = got[i]
        assert r["payload_bytes"] == len(raw) and r["payload_digest"] == base64.b32encode(hashlib.sha1(raw).digest()).decode() and r["complete"]
        assert (r["record_type"], r["refers_to"]) == (("response", None) if last[h or ""] == i else ("revisit", last[h or ""]))
    warc.write_archives(frame, str(tmp_path / "w"), segment_bytes=1000)
    records = warc.read_records(spark, str(tmp_path / "w"))
    whole = {r["id"]: r["payload"] for r in warc.reassemble(records).where("type = 'response'").collect()}
    assert bytes(whole[6]) == b"z" * 40_000 and bytes(whole[5]) == pages[4][2].encode()
    damaged = warc.reassemble(records.where("not (origin = 6 and segment = 3)")).where("id = 6").first()
    assert not damaged["complete"] and damaged["payload"] is None
    assert warc.digest(frame.limit(0)).count() == 0


def test_chunked_framing():
    for data in (b"", b"a", bytes(range(256)) * 99):
        assert warc.dechunk(warc.chunked(data, 100)) == data
    assert warc.dechunk(b"5\r\nab") is None and warc.dechunk(b"zz\r\n") is None


def brute_sets(texts):
    out = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        out.append(set() if not w else {tuple(w)} if len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)})
    return out


def brute_components(ids, sets):
    parent = {i: i for i in ids}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for (i, a), (j, b) in itertools.combinations(zip(ids, sets, strict=True), 2):
        if a and b and 100 * len(a & b) >= 80 * len(a | b):
            x, y = root(i), root(j)
            parent[max(x, y)] = min(x, y)
    return {i: root(i) for i in ids}


def near_copies(seed=6):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(300)]
    shared = [rng.choice(words) for _ in range(40)]
    texts = [None, "", " \t", "a b", "A  B", "a b c"]
    for family in range(12):
        base = [rng.choice(words) for _ in range(rng.randint(6, 120))] + (shared if family % 3 == 0 else [])
        for _ in range(rng.randint(1, 14)):
            copy = list(base)
            for _ in range(rng.randint(0, max(1, len(base) // 25))):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            texts.append(" ".join(copy))
    return texts


def test_join_equals_brute_force(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK_WEIGHT", 1500)  # many blocks
    texts = near_copies()
    frame = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, n int")
    sets = brute_sets(texts)
    want = brute_components(range(len(texts)), sets)
    rows = ngram_join.join_components(frame).collect()
    assert {r["doc_id"]: r["component_id"] for r in rows} == want
    assert {r["doc_id"]: r["n_shingles"] for r in rows} == {i: len(s) for i, s in enumerate(sets)}
    assert {r["doc_id"] for r in ngram_join.keep_one(frame).collect()} == {i for i in want if want[i] == i}
    twice = ngram_join.join_components(frame.unionByName(frame.where("doc_id < 20")))
    assert twice.count() == len(texts) + 20 and {r["doc_id"]: r["component_id"] for r in twice.collect()} == want
    assert ngram_join.join_components(frame.limit(0)).count() == 0


def test_kept_rows(spark, monkeypatch):
    copy = "one two three four five six seven eight"
    rows = [(1, copy, "a"), (2, copy, "b"), (2, copy, "b"), (3, copy, "c"), (3, "nine words that stand in no other text here", "d"), (None, "a row without any id stays", "e"), (4, None, "f"), (5, "", "g")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, component_id string")
    # An id with one row that stays keeps its other rows.
    want = {(1, "a"), (3, "c"), (3, "d"), (None, "e"), (4, "f"), (5, "g")}
    for bound in (ngram_join.BROADCAST_IDS, -1):
        monkeypatch.setattr(ngram_join, "BROADCAST_IDS", bound)
        got = ngram_join.keep_one(docs)
        assert got.columns == docs.columns
        assert {(r["doc_id"], r["component_id"]) for r in got.collect()} == want and got.count() == len(want)
    assert ngram_join.keep_one(docs.limit(0)).count() == 0


def test_prefixes_share_what_they_must():
    rng = random.Random(2)
    for _ in range(400):
        n = rng.randint(1, 120)
        a = set(rng.sample(range(10**6), n))
        b = set(a)
        for _ in range(rng.randint(0, n // 8 + 1)):
            b.discard(rng.choice(sorted(b))) if rng.random() < 0.5 and len(b) > 1 else b.add(rng.randrange(10**6))
        if 100 * len(a & b) >= 80 * len(a | b):
            pa, pb = (set(sorted(s)[: ngram_join.prefix_length(len(s))]) for s in (a, b))
            assert len(pa & pb) >= max(ngram_join.sure_shared(len(a)), ngram_join.sure_shared(len(b)))


def test_components_of_chains(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(20, 60)] + [(5, 7), (7, 5), (9, 9)], "a long, b long")
    got = {r["node"]: r["component"] for r in components.components(edges).collect()}
    assert got == {i: 20 for i in range(20, 61)} | {5: 5, 7: 5}


def test_search_equals_brute_force(spark):
    rng = np.random.default_rng(1)
    vecs = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(400)] + [(400, None), (401, [float("nan")] * 8), (402, [1.0] * 7 + [None]), (403, []), (404, [0.0] * 8)]
    vecs += [(500 + i, vecs[3][1]) for i in range(9)]
    frame = spark.createDataFrame(vecs, "vec_id long, embedding array<double>").withColumn("score", F.lit("x"))
    got: dict = {}
    for r in topk.top_k(frame, frame.where("vec_id % 50 = 0"), k=5, shard_rows=64).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    ok = {i: np.floor(256 * np.array(v)) for i, v in vecs if v and None not in v and np.isfinite(v).all()}
    for q in [i for i in ok if i % 50 == 0]:
        assert got.pop(q) == sorted(((i, int(ok[q] @ v)) for i, v in ok.items() if i != q), key=lambda x: (-x[1], x[0]))[:5]
    assert not got and topk.top_k(frame.limit(0), frame.limit(0)).count() == 0
    assert topk.top_k(frame.where("vec_id < 3"), frame.where("vec_id = 0")).count() == 2


def test_non_essential_lists_are_not_traversed():
    rng = np.random.default_rng(2)
    mat = np.floor(rng.normal(size=(2000, 32)) * np.r_[np.full(4, 400), np.full(28, 2)])
    shard, q = topk.Postings.of(np.arange(2000), mat), mat[7]
    truth = sorted(((int(mat[i] @ q), -i) for i in range(2000) if i != 7), reverse=True)[:5]
    ids, scores, everything = topk.maxscore(shard, q, 7, 5)
    assert [(int(s), -int(i)) for i, s in zip(ids, scores)] == truth and everything == np.count_nonzero(mat)
    ids, scores, touched = topk.maxscore(shard, q, 7, 5, theta=truth[-1][0])
    assert [(int(s), -int(i)) for i, s in zip(ids, scores)] == truth and touched < 0.2 * everything


def test_postings_of_sparse_vectors():
    rng = np.random.default_rng(5)
    mat = np.floor(rng.normal(size=(600, 40)) * 9) * (rng.random((600, 40)) < 0.15)
    shard = topk.Postings.of(np.arange(600), mat)
    assert len(shard.rows) == np.count_nonzero(mat)
    for own in range(0, 600, 23):
        truth = sorted(((int(mat[i] @ mat[own]), -i) for i in range(600) if i != own), reverse=True)[:5]
        for theta in (-np.inf, truth[-1][0], truth[2][0]):
            ids, scores, _ = topk.maxscore(shard, mat[own], own, 5, theta)
            assert [(int(s), -int(i)) for i, s in zip(ids, scores)] == [t for t in truth if t[0] >= theta]


def test_blocks_that_meet_groups_by_a_join(spark, monkeypatch):
    rng = np.random.default_rng(9)
    vecs = [(i, [float(x) for x in rng.normal(size=3 if i % 9 == 4 else 6)]) for i in range(700)]
    frame = spark.createDataFrame(vecs, "vec_id long, embedding array<float>").repartition(5)
    asked = frame.where("vec_id % 3 = 0")
    want = sorted(map(tuple, topk.top_k(frame, asked, shard_rows=40).collect()))
    for name, value in (("BROADCAST_BYTES", 0), ("QUERY_BLOCK", 16), ("GROUP_SHARDS", 2), ("SEED_ROWS", 8)):
        monkeypatch.setattr(topk, name, value)
    assert sorted(map(tuple, topk.top_k(frame, asked, shard_rows=40).collect())) == want and len(want) == 234 * 5


def test_rows_that_repeat_a_querys_id(spark):
    frame = spark.createDataFrame([(0, [1.0, 0.0]), (0, [0.0, 1.0])] + [(i, [float(i), 1.0]) for i in range(1, 5)] * 2, "vec_id long, embedding array<float>")
    rows = topk.top_k(frame, frame.where("vec_id = 0")).collect()
    assert sorted((r["rank"], r["score"]) for r in rows) == sorted([(k + 1, s * 65536) for k, s in enumerate((4, 4, 3, 3, 2))] + [(k, 65536) for k in range(1, 6)])


@pytest.fixture(scope="module")
def labeller():
    return html_blocks.trained()


def brute_article(page):
    body = re.search(r"<article>(.*?)(?:</article>|$)", page or "", re.S)
    parts = re.split(r"<(?:h1|p)>", body[1]) if body else []
    return "\n".join(t for p in parts if (t := " ".join(html.unescape(re.sub(r"<[^>]*>", " ", p)).split())))


def test_pages_give_their_articles(spark, labeller):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    rows = {r["page_id"]: r["html"] for r in pages.collect()}
    got = html_blocks.extract(pages, model=labeller).collect()
    wrong = [r["page_id"] for r in got if r["text"] != brute_article(rows[r["page_id"]])]
    assert len(got) == len(rows) and len(wrong) <= 0.01 * len(rows)
    assert all(r["n_chars"] == len(r["text"]) for r in got)


def test_labels_on_unseen_layouts(labeller):
    held = html_blocks.training_set(150, 77)
    scores = labeller.label([b for b, _ in held])
    wrong = sum(int(((s >= 0.5) != np.array(y, bool)).sum()) for s, (_, y) in zip(scores, held, strict=True))
    assert wrong <= 0.02 * sum(len(y) for _, y in held)


def test_blocks_of_odd_pages():
    texts = lambda p: [b.text for b in html_blocks.blocks_of(p)]
    assert texts(None) == texts("") == []
    assert texts("<p>a<p>b &amp c<br>d<script>x<p>y</script><li>e<li>f") == ["a", "b & c d", "e", "f"]
    assert texts("<title>t</title><body><div>x<!-- no --> y</div><style>z") == ["x y"]
    assert texts('<p title="a>b">q</p> loose <b>bold</b><p cut') == ["q", "loose bold"]


def test_extra_rows(spark, labeller):
    frame = spark.createDataFrame([(1, None, None, "t"), (2, "u", "", "t"), (2, "u", "<p>", "t")], "page_id long, url string, html string, text string")
    assert [(r["text"], r["n_chars"]) for r in html_blocks.extract(frame, model=labeller).collect()] == [("", 0)] * 3
    assert html_blocks.extract(frame.limit(0), model=labeller).count() == 0


def test_pipeline(spark):
    import corpus_pipeline
    from fuzzyplace.llm import langid, pii

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = corpus_pipeline.run(spark, SF).collect()
    model = langid.fit(docs)
    scorer = langid.Scorer(model)
    kept = [r for r in docs.collect() if (p := scorer.predict(r["text"]))[0] != "und" and p[1] >= 0.5]
    groups = brute_components([r["doc_id"] for r in kept], brute_sets([r["text"] for r in kept]))
    want = {r["doc_id"]: len(pii.redact(r["text"], pii.find(r["text"])).encode()) + 1 for r in kept if groups[r["doc_id"]] == r["doc_id"]}
    assert {r["doc_id"]: r["n_tokens"] for r in rows} == want
    step = docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        step = stage(spark, step, SF)
        assert step.columns == docs.columns


def test_padding_stays_exact_in_huge_counts():
    lengths, counts = [8, 16, 24, 65_536], [10**17, 1, 10**17, 3]
    got = packing.optimal_boundaries(lengths, counts, 3)
    cost = lambda bounds: sum(c * (min(b for b in bounds if b >= n) - n) for n, c in zip(lengths, counts, strict=True))
    assert cost(got) == min(cost([*c, 65_536]) for c in itertools.combinations(lengths[:-1], 2)) == 8
