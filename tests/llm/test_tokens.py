import random
import zlib

import numpy as np
import pytest
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from nearkeys.llm import bpe, packing, pieces, token_counts
from tests.llm import common

ODD = [
    "", " ", "  ", " a", "a ", " a  b\n\n c", "don't'll 'STOP' x²½ ºª", "<|endoftext|>hi<|startoftext|> x", "日本語 テスト", "e\u0301 é ﬁ", "aaaa" * 300,
    "a\nb \n c", "x\x1cy", "İstanbul Σ Ας", "\u00a0 a\u2003b", "😀 hi 😀😀", "the\u2581x \u2581 y", "<s>x</s>", "12345 6,7", "\ue000 p", "\x00\x01 \x7f", "ab" * 5000, "\t\tq",
]
ODD += ["hi 😀😀 there 🏳️‍🌈 end", "a 😀\n😀 b", "日本 語 e\u0301e x\u0301", "x<|endoftext|>y <|endoftext|> z", "𝔘𝔫𝔦 1𝟙 ²", "a\u2028b \u2003c 😀", "न\u094dन ক", "😀 " * 300, "a\x85b 😀", "ﬁ ﬁx 😀ﬁ"]
TEXT = st.text(alphabet=st.sampled_from("ab eTh'.,12\n\té ß²\u00a0\u0301Σ日\u2581<|>s😀𝟙"), max_size=40)


@pytest.fixture(scope="module")
def word():
    return bpe.WordIds("word_bpe_49k.json"), Tokenizer.from_file(bpe.place("word_bpe_49k.json"))


@pytest.fixture(scope="module")
def byte():
    return bpe.ByteCounts("byte_bpe_50k.json"), Tokenizer.from_file(bpe.place("byte_bpe_50k.json"))


@pytest.fixture(scope="module")
def piece():
    return pieces.Pieces("piece_bpe_32k.model"), sentencepiece.SentencePieceProcessor(model_file=bpe.place("piece_bpe_32k.model"))


def _same(texts, word, byte, piece):
    ids = [np.array(e.ids, "<u4").tobytes() for e in word[1].encode_batch(texts, add_special_tokens=False)]
    assert word[0](texts) == ids
    assert byte[0](texts) == [len(e.ids) for e in byte[1].encode_batch(texts, add_special_tokens=False)]
    want = piece[1].encode(texts)
    assert piece[0].encode(texts) == want
    assert [piece[0].decode_bytes(np.array(w, "<u4").tobytes()) for w in want] == [piece[1].decode(w) for w in want]


def test_libraries_agree_on_odd_texts(word, byte, piece):
    _same(ODD, word, byte, piece)


@settings(max_examples=150, deadline=None)
@given(st.lists(TEXT, min_size=1, max_size=4))
def test_libraries_agree(word, byte, piece, texts):
    _same(texts, word, byte, piece)


def test_unigram_viterbi_equals_the_library(tmp_path):
    """The same pieces as a unigram model, with scores by length: the library is the reference."""
    from sentencepiece import sentencepiece_model_pb2

    model = sentencepiece_model_pb2.ModelProto()
    with open(bpe.place("piece_bpe_32k.model"), "rb") as f:
        model.ParseFromString(f.read())
    rng = random.Random(2)
    model.trainer_spec.model_type = pieces.UNIGRAM
    for p in model.pieces:
        if p.type == pieces.NORMAL:
            p.score = -rng.uniform(3, 14) - 0.1 * len(p.piece)
    path = tmp_path / "unigram.model"
    path.write_bytes(model.SerializeToString())
    own, library = pieces.Pieces(str(path)), sentencepiece.SentencePieceProcessor(model_file=str(path))
    texts = ["the quick brown fox", "Ein schöner Tag, nicht?", " lead", "a  b", "日本語 x", "", "xqzv" * 9, "überall 12345"]
    assert own.encode(texts) == library.encode(texts)


def test_count_query_rows(spark):
    rows = [(1, None), (2, ""), (3, "hi there"), (3, "hi there"), (None, "x")]
    got = sorted((r.doc_id or 0, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.count_tokens(common.frame(spark, rows)).collect())
    assert got == [(0, 1, 1, False), (1, 0, 0, False), (2, 0, 0, False), (3, 8, 2, False), (3, 8, 2, False)]
    assert token_counts.count_tokens(common.frame(spark, [])).collect() == []


def test_tree_takes_the_first_bin_with_room():
    rng = random.Random(1)
    sizes = [rng.randint(1, 100) for _ in range(300)]
    bins = packing.first_fit_decreasing(sizes, 100)
    plain = []
    for i in sorted(range(300), key=lambda i: -sizes[i]):
        for b in plain:
            if sum(sizes[j] for j in b) + sizes[i] <= 100:
                b.append(i)
                break
        else:
            plain.append([i])
    assert bins == plain


def test_packing_covers_every_id_once(spark, word):
    rng = random.Random(4)
    docs = [(i, " ".join(rng.choices(["alpha", "beta", "Gamma!", "été"], k=rng.randint(0, 4000)))) for i in range(40)] + [(100, None), (101, ""), (None, "x y")]
    got = packing.pack(common.awkward(spark, docs), group_tokens=30_000).collect()
    want = {i: b + (1).to_bytes(4, "little") for (i, _), b in zip(docs, word[0]([t for _, t in docs]))}
    by_doc, by_seq = {}, {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_seq.setdefault(r.sequence_id, []).append(r)
    assert set(by_doc) == set(want)
    for i, rows in by_doc.items():
        at = 0
        for r in sorted(rows, key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(want[i]) // 4
            assert r.ids_crc32 == zlib.crc32(want[i][4 * at : 4 * (at + r.length)])
            at += r.length
        assert at == len(want[i]) // 4
    for rows in by_seq.values():
        at = 0
        for r in sorted(rows, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048 and (at == 2048 or at & (at - 1) == 0)
    assert packing.pack(common.frame(spark, [])).collect() == []


def test_piece_round_trip(spark):
    rows = [(1, None), (2, " two  words"), (3, "日本 😀"), (4, "")]
    df = common.frame(spark, rows)
    got = {r.doc_id: r.text for r in pieces.decode(pieces.encode(df)).collect()}
    assert got == {i: t or "" for i, t in rows}
    assert all(r.round_trip for r in pieces.round_trip(df).collect())


def test_piece_columns_equal_the_library(spark):
    """Ids, their number and CRC-32 of the query, with null ids, repeated rows, long and odd texts."""
    import zlib

    import sentencepiece

    from nearkeys.llm import bpe, pieces
    from tests.llm import common

    library = sentencepiece.SentencePieceProcessor(model_file=bpe.place("piece_bpe_32k.model"))
    rng = random.Random(14)
    vocabulary = [library.id_to_piece(i).replace("▁", " ") for i in range(300, 20_000, 7)]
    texts = ["".join(rng.choices(vocabulary, k=rng.randint(1, 30))) for _ in range(300)]
    texts += ["", None, " ", "  two  blanks ", "▁", "日本語 テキスト 😀", "a" * 50_000, "ab" * 3_000 + " end", "\n\n\ttab", "x" * 64, "x" * 65, "<s> </s> <unk> <0x41>"]
    rows = [*enumerate(texts), (0, texts[0]), (None, texts[1]), (None, None)]
    got = pieces.round_trip(common.awkward(spark, rows)).collect()
    own = lambda r: (str(r[0]), *r[1:])
    want = []
    for i, t in rows:
        raw = np.array(library.encode(t or ""), "<u4").tobytes()
        want.append((str(i), len(raw) // 4, zlib.crc32(raw)))
    assert sorted(own((r.doc_id, r.n_tokens, r.ids_crc32)) for r in got) == sorted(want)
    assert pieces.round_trip(common.awkward(spark, [])).collect() == []


def test_neighbours_are_what_merging_leaves():
    """The rule for two pieces side by side against merging their joined text."""
    from nearkeys.llm.pieces import _pieces

    tok = _pieces("piece_bpe_32k.model")
    search, rng = tok.search, random.Random(2)
    reach = set(search.ids.tolist())
    some = [p for p in tok.vocab if tok.vocab[p] in reach]
    pairs = [(rng.choice(some), rng.choice(some)) for _ in range(3000)]
    for p in rng.sample([p for p in some if len(p) > 2], 3000):
        at = rng.randrange(1, len(p))
        if p[:at] in tok.vocab and p[at:] in tok.vocab:
            pairs.append((p[:at], p[at:]))
    a, b = (np.array([tok.vocab[x[i]] for x in pairs]) for i in (0, 1))
    got = search.neighbours(a, b)
    from nearkeys.llm.merging import merge

    for x, i, j, ok in zip(pairs, a.tolist(), b.tolist(), got.tolist()):
        if i in reach and j in reach:
            out, _ = merge(search.table, np.array([tok.symbol[c] for c in x[0] + x[1]]), np.array([len(x[0] + x[1])]))
            assert (out.tolist() == [i, j]) == ok, x
