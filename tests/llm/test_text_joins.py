import random

import numpy as np
import pytest

from nearkeys.llm import jaccard_join, substrings
from nearkeys.llm.words import batch_words
from tests.llm import common


def _corpus(seed, n=90):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(400)]
    base = [" ".join(rng.choices(vocabulary, k=rng.randint(20, 120))) for _ in range(12)]
    passage = " ".join(rng.choices(vocabulary, k=40))
    out = []
    for i in range(n):
        w = rng.choice(base).split()
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(len(w))] = rng.choice(vocabulary)
        if rng.random() < 0.3:
            at = rng.randrange(len(w))
            w[at:at] = passage.split()
        out.append((i, ("\t" if i % 7 == 0 else " ").join(w)))
    return out


ODD = [(1000, None), (1001, ""), (1002, " \t\n "), (1003, "one two"), (1004, "One  TWO"), (1005, "a " * 400), (1006, "a " * 500), (1007, "x"), (1008, "ÉÉ é b c d"), (1009, "éé é b c d")]


@pytest.mark.parametrize("width,num", [(4, 85), (5, 80)])
def test_join_equals_brute_force(spark, width, num):
    docs = _corpus(width) + ODD
    got = jaccard_join.ngram_jaccard_join(common.awkward(spark, docs), width=width, num=num).collect()
    want = common.jaccard_components(docs, width, num, 100)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want and len(got) == len(docs)
    assert sum(c != i for i, (_, c) in want.items()) > 5


def test_join_opens_large_groups(spark):
    """Two families whose members link across only at their edge: the link between groups must be found."""
    rng = random.Random(5)
    base = [f"v{i}" for i in range(300)]
    docs = []
    for i in range(160):
        w = list(base)
        for j in range(0, 300, 10):
            if i >= 80 and j < 90 or rng.random() < 0.02:
                w[j] = f"r{i if rng.random() < 0.1 else 0}_{j}"
        docs.append((i, " ".join(w)))
    got = jaccard_join.ngram_jaccard_join(common.frame(spark, docs)).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == common.jaccard_components(docs, 4, 85, 100)


def test_join_repeated_and_null_ids_and_empty_table(spark):
    docs = [(5, "a b c d e"), (5, "a b c d e"), (None, "a b c d e"), (7, "a b c d e"), (7, "q r s t"), (8, None), (8, ""), (None, None)]
    got = sorted((r.doc_id or -1, r.n_shingles, r.component_id or -1) for r in jaccard_join.ngram_jaccard_join(common.frame(spark, docs)).collect())
    assert got == [(-1, 0, -1), (-1, 2, -1), (5, 2, 5), (5, 2, 5), (7, 1, 5), (7, 2, 5), (8, 0, 8), (8, 0, 8)]
    assert jaccard_join.ngram_jaccard_join(common.frame(spark, [])).collect() == []
    assert jaccard_join.keep_first(common.frame(spark, [])).collect() == []


def _two_texts_of_one_id():
    """Ids 1 (two texts with sets of one size) and 2 (nearly the second of them)."""
    rng = random.Random(8)
    a, b = ([f"{p}{rng.randrange(10**6)}" for _ in range(40)] for p in "ab")
    return [(1, " ".join(a)), (1, " ".join(b)), (2, " ".join([*b, "more"])), (3, "quite another text of few words")]


def test_join_keeps_links_of_each_text_of_an_id(spark):
    docs = _two_texts_of_one_id()
    got = sorted((r.doc_id, r.component_id) for r in jaccard_join.ngram_jaccard_join(common.frame(spark, docs)).collect())
    assert got == [(1, 1), (1, 1), (2, 1), (3, 3)]


def test_keep_first_judges_rows(spark):
    """Of rows that share an id only those that are alike go; other columns and their types stay."""
    docs = _two_texts_of_one_id()
    docs += [(1, docs[0][1]), (None, docs[0][1]), (9, ""), (9, ""), (4, docs[3][1])]
    got = jaccard_join.keep_first(common.awkward(spark, docs))
    assert got.columns == [c.split()[0] for c in common.DOCS.split(", ")]
    want = [(-1, docs[0][1]), (1, docs[0][1]), (1, docs[1][1]), (3, docs[3][1]), (9, ""), (9, "")]
    assert sorted((r.doc_id or -1, r.text) for r in got.collect()) == sorted(want)
    unique = [(i, t) for i, (_, t) in enumerate(docs)]
    assert sorted(r.doc_id for r in jaccard_join.keep_first(common.frame(spark, unique)).collect()) == [0, 1, 3, 6, 7]


def _letter_patterns(n):
    """Two words that every sum of letters times powers of an odd base modulo 2**64 takes for one."""
    x, y = "ab", "ba"
    while len(x) < n:
        x, y = x + y, y + x
    return x, y


def test_words_of_complementary_letters_are_told_apart(spark):
    x, y = _letter_patterns(1024)
    tail = " ".join(f"t{i}" for i in range(12))
    docs = [(1, f"{x} {tail}"), (2, f"{y} {tail}"), (3, " ".join([x] * 20)), (4, " ".join([y] * 20))]
    got = jaccard_join.ngram_jaccard_join(common.frame(spark, docs), width=13, num=90).collect()
    assert {r.doc_id: r.component_id for r in got} == {i: i for i in range(1, 5)}
    cut = substrings.remove_repeats(common.frame(spark, docs)).collect()
    assert [r.n_removed for r in cut] == [0] * 4


def test_passages_of_complementary_words_are_told_apart(spark):
    """The same pattern over words instead of letters."""
    x, y = (t.replace("a", "left ").replace("b", "right ") for t in _letter_patterns(2048))
    docs = [(1, f"begin {x} end"), (2, f"begin {y} end")]
    got = substrings.remove_repeats(common.frame(spark, docs)).collect()
    assert {r.doc_id: (r.n_words, r.kept) for r in got} == {i: (n, " ".join(k)) for i, (n, k) in common.cut(docs, 13).items()}


def test_very_long_texts(spark):
    rng = random.Random(4)
    long = " ".join(f"w{rng.randrange(5000)}" for _ in range(60_000))
    word = "z" * 300_000
    docs = [(1, long), (2, long + " and more"), (3, word), (4, word + " " + word), (5, "short one")]
    got = jaccard_join.ngram_jaccard_join(common.frame(spark, docs)).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == common.jaccard_components(docs, 4, 85, 100)
    cut = substrings.remove_repeats(common.frame(spark, docs)).collect()
    assert {r.doc_id: r.kept for r in cut} == {i: " ".join(k) for i, (_, k) in common.cut(docs, 13).items()}


def test_join_with_crowded_tokens(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "CROWDED_GROUPS", 1)
    docs = _corpus(17)
    got = jaccard_join.ngram_jaccard_join(common.frame(spark, docs)).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == common.jaccard_components(docs, 4, 85, 100)


def test_prefixes_start_with_tokens_of_one_document(spark):
    """A long passage in all documents: their own words suffice for the prefix, however the rows are dealt."""
    passage = " ".join(f"p{i}" for i in range(120))
    docs = [(i, " ".join(f"d{i}_{j}" for j in range(60)) + " " + passage) for i in range(40)]
    for parts in (1, 40):
        rows = common.frame(spark, docs, "rid long, text string").repartition(parts)
        got = jaccard_join.signatures(rows, width=5, num=80, den=100, fold_case=True).select("prefix").collect()
        tokens = [t for r in got for t in r.prefix]
        assert len(got) == 40 and len(tokens) == len(set(tokens)) == 40 * 36


def test_join_with_full_tables_of_tokens(spark, monkeypatch):
    """Table and list too small for the tokens: only the order suffers."""
    monkeypatch.setattr(jaccard_join, "REPEATED_BITS", jaccard_join.COUNT_PARTS * 8)
    monkeypatch.setattr(jaccard_join, "HEAVY_TOKENS", 0)
    docs = _corpus(29)
    got = jaccard_join.ngram_jaccard_join(common.frame(spark, docs)).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == common.jaccard_components(docs, 4, 85, 100)


def test_prefixes_follow_exact_counts_where_the_table_is_full(spark, monkeypatch):
    """More repeated tokens than the table can hold, and few documents a chunk: a document's own tokens still come first."""
    monkeypatch.setattr(jaccard_join, "REPEATED_BITS", jaccard_join.COUNT_PARTS * 8)
    monkeypatch.setattr(jaccard_join, "HEAVY_TOKENS", 0)
    monkeypatch.setattr(jaccard_join, "CHUNK_TOKENS", 1000, raising=False)
    shared = [" ".join(f"s{k}_{i}" for i in range(120)) for k in range(30)]
    docs = [(2 * k + j, " ".join(f"d{2 * k + j}_{i}" for i in range(60)) + " " + passage) for k, passage in enumerate(shared) for j in (0, 1)] + [(900, ""), (901, None)]
    rows = common.frame(spark, docs, "rid long, text string").repartition(5)
    got = {r.rid: r for r in jaccard_join.signatures(rows, width=5, num=80, den=100, fold_case=True).collect()}
    tokens = [t for r in got.values() for t in r.prefix]
    assert sorted(got) == [i for i, _ in docs] and len(tokens) == len(set(tokens)) == 60 * 36
    assert [got[i].n for i in (0, 900, 901)] == [176, 0, 0]


def test_copies_do_not_make_tokens_frequent(spark, monkeypatch):
    """Texts that occur three times each, and share a passage with one other text: no prefix tokens of different texts meet."""
    monkeypatch.setattr(jaccard_join, "CHUNK_TOKENS", 3000, raising=False)
    seen = []
    table = jaccard_join.scratch.table
    monkeypatch.setattr(jaccard_join.scratch, "table", lambda df, label, **kw: seen.append((label, table(df, label, **kw))) or seen[-1][1])
    monkeypatch.setattr(jaccard_join.scratch, "drop", lambda *_: None)
    docs = [(100 * c + i, " ".join([f"d{i}_{j}" for j in range(60)] + [f"p{i // 2}_{j}" for j in range(120)])) for i in range(40) for c in range(3)]
    for bits in (jaccard_join.REPEATED_BITS, jaccard_join.COUNT_PARTS * 8):
        monkeypatch.setattr(jaccard_join, "REPEATED_BITS", bits)
        got = jaccard_join.ngram_jaccard_join(common.frame(spark, docs)).collect()
        assert {r.doc_id: r.component_id for r in got} == {i: i % 100 for i, _ in docs}
        assert [t.count() for label, t in seen if label == "cells"] == [0]
        seen.clear()


def test_cut_equals_brute_force(spark):
    docs = _corpus(3) + ODD
    got = substrings.remove_repeats(common.awkward(spark, docs)).collect()
    want = common.cut(docs, 13)
    assert {r.doc_id: (r.n_words, r.kept) for r in got} == {i: (n, " ".join(k)) for i, (n, k) in want.items()}
    assert sum(r.n_removed for r in got) > 500
    for r in got:
        assert sum(s.end - s.start for s in r.removed) == r.n_removed


def test_cut_with_hot_keys(spark, monkeypatch):
    monkeypatch.setattr(substrings, "HOT_ROWS", 2)
    docs = _corpus(13)
    got = substrings.remove_repeats(common.frame(spark, docs)).collect()
    assert {r.doc_id: (r.n_words, r.kept) for r in got} == {i: (n, " ".join(k)) for i, (n, k) in common.cut(docs, 13).items()}


def test_cut_runs_and_boundaries(spark):
    """Runs of one word, of two words, and windows at the very ends of documents."""
    docs = [(1, "z " * 30), (2, "q " + "z " * 14 + "q"), (3, "a b " * 20), (4, "x " + "b a " * 9), (5, " ".join("abcdefghijklm")), (6, " ".join("0abcdefghijklm9")), (7, " ".join("abcdefghijkl"))]
    got = substrings.remove_repeats(common.frame(spark, docs)).collect()
    assert {r.doc_id: (r.n_words, r.kept) for r in got} == {i: (n, " ".join(k)) for i, (n, k) in common.cut(docs, 13).items()}


def test_cut_repeated_null_ids_and_empty_table(spark):
    text = " ".join("abcdefghijklmnop")
    got = substrings.remove_repeats(common.frame(spark, [(4, text), (4, text), (None, text), (9, text)])).collect()
    assert sorted((r.doc_id or 0, r.n_removed) for r in got) == [(0, 0), (4, 0), (4, 0), (9, 16)]
    assert substrings.remove_repeats(common.frame(spark, [])).collect() == []


def test_anchor_depends_on_the_window_alone():
    import pyarrow as pa

    rng = random.Random(11)
    for _ in range(60):
        window = [rng.choice("abcde") for _ in range(13)]
        seen = set()
        for _ in range(8):
            left, right = ([rng.choice("abcdefgh") for _ in range(rng.randint(0, 9))] for _ in range(2))
            _, _, w = next(batch_words(pa.array([" ".join(left + window + right)]), fold_case=False))
            starts, _ = substrings.windows(w, 13)
            seen.add(int(substrings.anchors(w, starts)[np.flatnonzero(starts == len(left))[0]]))
        assert len(seen) == 1
