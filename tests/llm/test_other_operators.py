import hashlib
import io
import itertools
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from nearkeys import scratch
from nearkeys.llm import embeddings, fingerprints, queries, toxicity, url_filters, warc
from tests.llm import common

PAGES = "page_id long, url string, html string, payload string, digest string"


# --- WARC -------------------------------------------------------------------------------------------


def _pages(spark, rows):
    return spark.createDataFrame([(i, u, h, "p", "d") for i, u, h in rows], PAGES)


def test_archives_round_trip(spark):
    big = "<p>é" + "x" * 3_000_000
    rows = [(3, "http://a/b", "y" * 200), (1, None, "y" * 200), (2, "http://x\r\ny", "y" * 200), (4, "u", None), (5, "u", ""), (6, "u", "y" * 99), (7, "u", "y" * 99), (8, "u", big), (9, "u", big), (1, None, "y" * 200), (None, "u", "y" * 200)]
    manifest = warc.write_archives(_pages(spark, rows), scratch.folder(spark, "t"))
    got = sorted(((r.page_id or 0, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc.payload_table(warc.read_chunks(manifest, data=False)).collect()), key=str)
    want = []
    for i, _, h in rows:
        raw = (h or "").encode()
        same = [j for j, _, x in rows if x == h and len(raw) >= 100 and j is not None]
        first = min(same) if same and i is not None else None
        revisit = first is not None and first != i
        want.append((i or 0, len(raw), hashlib.sha256(raw).hexdigest(), "revisit" if revisit else "response", first if revisit else None))
    assert got == sorted(want, key=str)
    chunks = warc.read_chunks(manifest, chunk_bytes=65_536)
    parts = chunks.filter("record_id = '<urn:page:8>'").orderBy("chunk_no").collect()
    assert b"".join(bytes(p["data"]) for p in parts) == big.encode() and max(p.chunk_bytes for p in parts) == 65_536
    sha = hashlib.sha256()
    for p in parts:
        sha.update(bytes(p["data"]))
        assert p.digest_so_far == sha.hexdigest()
    assert [p["last"] for p in parts] == [False] * (len(parts) - 1) + [True]


def test_empty_pages(spark):
    manifest = warc.write_archives(_pages(spark, []), scratch.folder(spark, "t"))
    assert warc.payload_table(warc.read_chunks(manifest)).collect() == []


def test_damaged_archive_is_refused():
    out = io.BytesIO()
    warc.write_record(out, 1, "u", memoryview(b"z" * 5000), hashlib.sha256(b"z" * 5000).hexdigest())
    raw = out.getvalue()
    assert len(list(warc.read_archive(io.BytesIO(raw + raw), "two"))) == 2
    with pytest.raises((EOFError, zlib.error)):
        list(warc.read_archive(io.BytesIO(raw[:-30]), "cut"))


# --- url rules --------------------------------------------------------------------------------------

URLS = [
    "http://a.example.com/en/1", "https://WWW.Example.com/en/", "http://example.com", "http://example.com/", "ftp://x.net/es/q?x", "http://x.net/es", "net/es/", "http://notexample.com/en/x", None, "",
    "http://example.com?/en/", "http://example.com/en/#x", "http://u.net/fr/../y", "x://y://z.net/es/", "http://com/", "http://.com/", "http://example.org/en/", "http://example.com./en/x",
]


def _verdict(url):
    host, path = "", ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:cut])
        path = rest[cut:]
        path = path[: min([path.find(c) for c in "?#" if c in path], default=len(path))]
    best = max(((h + p, v) for v, h, p in queries.URL_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)), key=lambda x: len(x[0]), default=(None, "allow"))
    return host, path, *best


def test_urls_equal_plain_rules(spark):
    rows = [(i, u) for i, u in enumerate(URLS * 2)]
    df = spark.createDataFrame([(i, u, "x", "y") for i, u in rows], "page_id long, url string, host string, key string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filters.judge_urls(df, url_filters.rule_table(spark, queries.URL_RULES)).collect()}
    assert got == {i: _verdict(u) for i, u in rows}
    assert url_filters.judge_urls(df.limit(0), url_filters.rule_table(spark, queries.URL_RULES)).collect() == []


def test_cascade_is_exact(spark):
    listed = {f"k{i}" for i in range(0, 3000, 7)}
    keys = [f"k{i}" for i in range(3000)]
    make = lambda ks: spark.createDataFrame([(k,) for k in ks] + [(None,)], "key string")
    cascade = url_filters.build_cascade(make(listed), make(keys), first_rate=0.3)
    assert len(cascade.levels) > 2
    assert cascade.holds(keys).tolist() == [k in listed for k in keys]
    assert not url_filters.build_cascade(make([]), make(keys)).holds(keys).any()


# --- vectors ----------------------------------------------------------------------------------------


@pytest.mark.parametrize("cell_rows,centroids,crowded,visits", [(40, 4096, 4, 8), (8, 4, 1, 1000)])
def test_vectors_equal_brute_force(spark, monkeypatch, cell_rows, centroids, crowded, visits):
    """With one level of cells, and with crowded cells cut again and again."""
    levels, cut = [], embeddings._cut_crowded
    monkeypatch.setattr(embeddings, "_cut_crowded", lambda *a: (levels.append(cut(*a)), levels[-1])[1])
    for name, value in (("CELL_ROWS", cell_rows), ("BLOCK_ROWS", 16), ("MAX_CENTROIDS", centroids), ("CROWDED", crowded), ("MOST_VISITS", visits), ("DEALT_ROWS", 32)):
        monkeypatch.setattr(embeddings, name, value)
    rng = np.random.default_rng(3)
    centre = rng.standard_normal((20, 8))
    x = centre[rng.integers(0, 20, 300)] + 0.25 * rng.standard_normal((300, 8))
    rows = [(i, [float(v) for v in x[i]], int(i % 2)) for i in range(300)]
    rows += [(400, rows[0][1], 0), (401, rows[0][1], 0), (402, None, 0), (403, [0.0] * 8, 0), (404, [float("nan")] * 8, 0), (405, rows[0][1], None), (406, [1.0, None] + [0.0] * 6, 0), (407, [float("inf")] * 8, 0), (408, [2.0], 0), (409, [4.0], 0), (410, [], 0), (None, rows[0][1], 0)]
    df = spark.createDataFrame([(i, v, l, "r", 1) for i, v, l in rows], "vec_id long, embedding array<double>, label int, rep string, n int")
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in embeddings.near_duplicate_vectors(df).collect() if r.vec_id is not None}
    fine = {i: (np.array(v, float), l) for i, v, l in rows if i is not None and v and l is not None and None not in v and np.isfinite(v).all() and any(v)}
    links = []
    for a, b in itertools.combinations(fine, 2):
        (u, la), (w, lb) = fine[a], fine[b]
        if la == lb and len(u) == len(w) and u @ w / np.linalg.norm(u) / np.linalg.norm(w) >= 0.93:
            links.append((a, b))
    comp = common.components([i for i, _, _ in rows if i is not None], links)
    for i, c in comp.items():
        assert got[i] == (sum(i in p for p in links), c, i == c)
    assert len(links) > 200 and (crowded > 1 or sum(x is not None for x in levels) > 0)
    assert embeddings.near_duplicate_vectors(df.limit(0)).collect() == []


# --- fingerprints -----------------------------------------------------------------------------------


def test_edits_and_estimates(spark):
    rng = random.Random(6)
    texts = [(i * 7, " ".join(f"w{rng.randrange(300)}" for _ in range(rng.randint(0, 600)))) for i in range(30)] + [(5, None), (6, ""), (8, "é" * 11), (9, "a b"), (10, "a b")]
    df = common.awkward(spark, texts)
    got = {r.doc_id: r for r in fingerprints.fingerprint_edits(df).collect()}
    order = sorted(texts)
    for (i, t), (_, nxt) in zip(order, order[1:] + order[:1]):
        t, nxt = t or "", nxt or ""
        k = len(t) // 4
        edited = t[: len(t) - k] + nxt[:k]
        assert got[i].n_chars == len(t) and got[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        sets = [common.shingle_set(x, 5, fold=False) for x in (t, edited, nxt)]
        for est, a, b in ((got[i].near_edited, sets[0], sets[1]), (got[i].near_next, sets[0], sets[2])):
            true = len(a & b) / len(a | b) if a | b else 1.0
            assert abs(est - true) < (1e-9 if len(a | b) <= fingerprints.K else 0.2)
    assert got[9].fingerprint == got[10].fingerprint and got[5].fingerprint == got[6].fingerprint == ""
    assert fingerprints.fingerprint_edits(common.frame(spark, [])).collect() == []
    twice = fingerprints.fingerprint_edits(common.frame(spark, [(1, "b c d"), (1, "a"), (2, "x" * 8), (None, "q" * 8)])).collect()
    assert len(twice) == 4
    assert {r.edited_sha256 for r in twice if r.doc_id == 2} == {hashlib.sha256(b"xxxxxxa").hexdigest()}


def test_merged_parts_equal_the_whole(spark):
    rng = random.Random(7)
    words = [f"w{rng.randrange(5000)}" for _ in range(2000)]
    df = spark.createDataFrame([(1, " ".join(words))], "doc_id long, text string")
    whole = fingerprints.sketch(df, "text", "s").first().s
    cuts = spark.createDataFrame([(1, " ".join(words[a : a + 504])) for a in range(0, 2000, 500)], "doc_id long, text string")
    parts = fingerprints.sketch(cuts, "text", "s")
    assert fingerprints.merge_parts(parts, "doc_id", "s").first().s == whole
    est = fingerprints.sketch(df, "text", "s").select(fingerprints.distinct_shingles(F.col("s")).alias("n"), fingerprints.containment(F.col("s"), F.col("s")).alias("c")).first()
    assert abs(est.n / 1996 - 1) < 0.35 and est.c == 1.0


def test_fingerprints_stay_native(spark):
    plan = fingerprints.fingerprint_edits(common.frame(spark, [(1, "a b"), (2, "c")]))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


# --- toxicity ---------------------------------------------------------------------------------------


def test_toxicity_learns_from_document_labels(spark):
    rng = random.Random(8)
    rows, labels, bad = [], [], {}
    for i in range(600):
        sentences = [" ".join(f"word{rng.randrange(200)}" for _ in range(8)) for _ in range(6)]
        toxic = rng.random() < 0.25
        if toxic:
            at = rng.randrange(6)
            sentences[at] += " " + rng.choice(["vilest", "vilely", "vile", "grumf"])
            bad[i] = at
        rows.append((i, ". ".join(sentences) + "."))
        labels.append((i, int(toxic)))
    rows += [(700, None), (701, ""), (702, "...")]
    labels += [(None, 1), (5, None), (701, None)]
    df, lab = common.awkward(spark, rows), spark.createDataFrame(labels, "doc_id long, toxic int")
    got = {r.doc_id: r for r in toxicity.score_documents(df, lab).collect()}
    for i, t in labels[:600]:
        assert got[i].held_out == (zlib.crc32(str(i).encode()) % 5 == 0)
    held = [(got[i].predicted, t) for i, t in labels[:600] if got[i].held_out]
    assert sum(p == t for p, t in held) >= 0.97 * len(held)
    assert all(got[i].predicted == 0 and 0 <= got[i].score <= 1 for i in (700, 701, 702))
    found = toxicity.locate(df, toxicity.fit(df, lab)).collect()
    hits = sum(("vil" in r.sentence or "grumf" in r.sentence) for r in found)
    assert hits == len(found) and hits >= 0.9 * len(bad)
    # scores never depend on labels of the held-out fold
    other = spark.createDataFrame([(i, 1 - t if i is not None and t is not None and zlib.crc32(str(i).encode()) % 5 == 0 else t) for i, t in labels], "doc_id long, toxic int")
    assert {r.doc_id: r.score for r in toxicity.score_documents(df, other).collect()} == {i: r.score for i, r in got.items()}
    assert toxicity.score_documents(df, lab.limit(0)).filter("predicted = 1").count() == 0


def test_noisy_or_and_its_slope_by_hand():
    rng = np.random.default_rng(3)
    owner = np.array([0, 0, 0, 1, 3, 3])
    z, y = rng.normal(size=6), np.array([1, 0, 0, 1])

    def total(z):
        p, out = 1 / (1 + np.exp(-z)), []
        for d in range(4):
            miss = 1.0
            for s in np.flatnonzero(owner == d):
                miss *= 1 - p[s]
            out.append(1 - miss)
        return np.array(out)

    assert np.allclose(toxicity.noisy_or(1 / (1 + np.exp(-z)), owner, 4), total(z))

    def loss(z, positive):
        t = np.clip(total(z), 1e-6, 1 - 1e-12)
        return sum(-positive * np.log(t[d]) if y[d] == 1 else -np.log(1 - t[d]) for d in range(4))

    for positive in (1.0, 8.0):
        by_hand = [(loss(z + h, positive) - loss(z - h, positive)) / 2e-6 for h in np.eye(6) * 1e-6]
        assert np.allclose(toxicity._slope(z, owner, y, positive), by_hand, atol=1e-5)


def test_toxicity_of_odd_rows(spark):
    rng = random.Random(5)
    rows = [(i, " ".join(f"w{rng.randrange(90)}" for _ in range(20)) + (" grumf" if i % 3 == 0 else "")) for i in range(200)]
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(200)] + [(0, 0)], "doc_id long, toxic int")
    long = "calm words here. " * 60_000
    rows += [(3, rows[3][1]), (None, rows[6][1]), (None, None), (500, long), (501, long + "grumf"), (502, "grumf")]
    got = toxicity.score_documents(common.awkward(spark, rows), labels).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 for r in got)
    by = {}
    for r in got:
        by.setdefault(r.doc_id, set()).add((r.held_out, r.predicted))
    assert by[3] == {(zlib.crc32(b"3") % 5 == 0, 1)} and by[None] == {(None, 1), (None, 0)}
    assert [next(iter(by[i]))[1] for i in (500, 501, 502)] == [0, 1, 1]
    empty = toxicity.score_documents(common.awkward(spark, []), labels)
    assert empty.collect() == [] and empty.columns == ["doc_id", "held_out", "score", "predicted"]


def test_long_texts_and_vectors(spark):
    rng = random.Random(6)
    long = " ".join(f"w{rng.randrange(3000)}" for _ in range(40_000))
    got = {r.doc_id: r for r in fingerprints.fingerprint_edits(common.awkward(spark, [(1, long), (2, long), (10**15, "z" * 200_000)])).collect()}
    edited = long[: len(long) - len(long) // 4] + long[: len(long) // 4]
    assert got[1].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and got[1].near_next == 1.0 and got[1].fingerprint == got[2].fingerprint
    wide = [rng.gauss(0, 1) for _ in range(20_000)]
    rows = [(1, wide, 1), (2, [2 * x for x in wide], 1), (3, wide[:-1], 1), (4, wide, 2), (5, wide, None)]
    out = embeddings.near_duplicate_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()
    assert {r.vec_id: (r.n_links, r.component_id, r.kept) for r in out} == {1: (1, 1, True), 2: (1, 1, False), 3: (0, 3, True), 4: (0, 4, True), 5: (0, 5, True)}


def test_next_ids_of_skewed_ids(spark, monkeypatch):
    monkeypatch.setattr(fingerprints, "RANGE_IDS", 50)
    ids = [*range(400), 10**17, -(10**17), -(10**17) + 3]
    got = dict(map(tuple, fingerprints._following(spark.createDataFrame([(i,) for i in ids], "doc_id long")).collect()))
    ids.sort()
    assert got == dict(zip(ids, [*ids[1:], ids[0]]))
    assert fingerprints._following(spark.createDataFrame([], "doc_id long")).collect() == []


def test_archives_are_read_one_task_each(spark):
    rows = [(i, f"http://h/{i}", f"payload {i} " * 40) for i in range(60)]
    manifest = warc.write_archives(_pages(spark, rows).repartition(6), scratch.folder(spark, "t"))
    chunks = warc.read_chunks(manifest, data=False)
    assert chunks.rdd.getNumPartitions() == manifest.count()
    assert sorted(r.page_id for r in warc.payload_table(chunks).collect()) == list(range(60))
