"""The chain of stages on planted documents, each stage against brute force on what its predecessor kept."""

import random
import zlib

import pytest

import corpus_pipeline
from nearkeys.llm import toxicity
from tests.llm import common

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rid string, carry string"


def _documents():
    rng = random.Random(21)

    def words(n, of="w"):
        return [f"{of}{rng.randrange(4000)}" for _ in range(n)]

    rows, toxic = [], {}
    passage = words(60, "p")
    for i in range(260):
        w = words(rng.randint(30, 90))
        if i % 4 == 0:
            w[rng.randrange(len(w))] = rng.choice(["vilest", "vilely", "grumf"])
        if i % 7 == 3:
            at = rng.randrange(len(w))
            w[at:at] = passage
        rows.append((i, " ".join(w) + "."))
        toxic[i] = int(i % 4 == 0)
    clean = [r for r in rows if r[0] % 4]
    rows += [(300 + j, clean[j][1]) for j in range(20)]  # exact copies
    rows += [(330 + j, clean[30 + j][1] + " more") for j in range(20)]  # near copies
    rows += [(400, None), (401, ""), (402, " \t "), (None, clean[50][1]), (None, None)]
    # one id, two texts, and a near copy of the second
    a, b = " ".join(words(50, "a")), " ".join(words(50, "b"))
    rows += [(410, a), (410, b), (410, b), (411, b + " more")]
    rows.append((420, " ".join(words(9_000, "long"))))
    return rows, toxic


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("pipeline"))
    rows, toxic = _documents()
    spark.createDataFrame([(i, t, "en", "s", len(t) if t is not None else None, "x", "y") for i, t in rows], SCHEMA).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(list(toxic.items()), "doc_id long, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def _stage(spark, name, docs, path, tmp):
    out = dict(corpus_pipeline.STAGES)[name](spark, docs, path)
    if name != "packing":
        assert out.columns == corpus_pipeline.COLUMNS
    out.write.parquet(f"{tmp}/{name}")
    return spark.read.parquet(f"{tmp}/{name}")


def _rows(df):
    return sorted(((r.doc_id, r.text) for r in df.collect()), key=str)


def test_stages_equal_brute_force(spark, folder, tmp_path):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    source = _rows(docs)

    clean = _stage(spark, "toxicity", docs, folder, tmp_path)
    scores = {r.doc_id: r.score for r in toxicity.score_documents(docs, spark.read.parquet(f"{folder}/labels.parquet")).collect() if r.doc_id is not None and r.doc_id < 400}
    kept = _rows(clean)
    assert kept == [r for r in source if scores.get(r[0], 0.0) < 0.5]
    held = [i for i in range(0, 260, 4) if zlib.crc32(str(i).encode()) % 5 == 0]
    assert sum(scores[i] >= 0.5 for i in held) >= 0.9 * len(held) and sum(scores[i] >= 0.5 for i in range(260) if i % 4) <= 6

    single = _stage(spark, "ngram_jaccard_join", clean, folder, tmp_path)
    numbered = list(enumerate(sorted((r for r in kept if r[0] is not None), key=lambda r: r[0])))
    group = common.jaccard_components([(n, t) for n, (_, t) in numbered], 5, 80, 100)
    want = [r for n, r in numbered if group[n][1] == n] + [r for r in kept if r[0] is None]
    assert _rows(single) == sorted(want, key=str)
    assert {r[1] for r in want if r[0] == 410} == {t for i, t in source if i == 410} and 411 not in {r[0] for r in want}

    cut = _stage(spark, "substring_dedup", single, folder, tmp_path)
    where = {}
    for i, t in want:
        w = common.words(t)
        for k in range(len(w) - 12 if i is not None else 0):
            where.setdefault(tuple(w[k : k + 13]), set()).add(i)
    left = []
    for i, t in want:
        w, gone = common.words(t), set()
        for k in range(len(w) - 12 if i is not None else 0):
            if min(where[tuple(w[k : k + 13])]) < i:
                gone |= set(range(k, k + 13))
        left.append((i, " ".join(x for k, x in enumerate(w) if k not in gone) if gone else t))
    assert _rows(cut) == sorted(left, key=str) and sum(len(a[1] or "") for a in want) > sum(len(a[1] or "") for a in left) + 3_000
    assert all(r.n_chars == (len(r.text) if r.text is not None else None) for r in cut.collect())

    packed = _stage(spark, "packing", cut, folder, tmp_path)
    from tokenizers import Tokenizer

    from nearkeys.llm.bpe import place

    library = Tokenizer.from_file(place("word_bpe_49k.json"))
    tokens = sorted((i, len(library.encode(t or "", add_special_tokens=False).ids) + 1) for i, t in left if i is not None)
    got = {}
    for r in packed.collect():
        got[r.doc_id, r.doc_tokens] = got.get((r.doc_id, r.doc_tokens), 0) + r.length
    assert sum(got.values()) == sum(len(library.encode(t or "", add_special_tokens=False).ids) + 1 for _, t in left)
    assert set(tokens) <= set(got)


def test_chain_is_its_stages(spark, folder, tmp_path):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    for name, _ in corpus_pipeline.STAGES:
        docs = _stage(spark, name, docs, folder, tmp_path)
    cols = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
    chain = corpus_pipeline.run(spark, folder).select(cols)
    # which piece of a document lies where depends on how tasks are cut; documents and their tokens do not
    one = lambda df: sorted(((r.doc_id, r.doc_tokens) for r in df.select("doc_id", "doc_tokens").distinct().collect()), key=str)
    assert one(chain) == one(docs) and chain.groupBy().sum("length").first()[0] == docs.groupBy().sum("length").first()[0]


def test_chain_of_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).collect() == []
