"""Encoding and decoding with sentence-piece models, by a batched Viterbi search.

Words of equal length advance together, one character a step.  The hashes of all substrings that end
there are rolled forward, probe the sorted piece keys, and the best piece of each word is kept as its
back-pointer.  In a unigram model the best is the greatest sum of scores.

In a merge-type model ids are defined by merges in score order.  A sequence of pieces is the result of the
merges if and only if every two neighbours are: undoing both pieces from their last merge backwards never
meets a pair across the boundary that would have merged before.  So the search admits only steps whose
two pieces may be neighbours; exactly one path is left, and that is the merges' result.
"""

from __future__ import annotations

import functools
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys.llm.arrow import slices
from nearkeys.llm.bpe import CACHE_WORDS, _Remembered, place
from nearkeys.llm.merging import NO_RANK, PairTable, merge

BLANK = "▁"
UNIGRAM, MERGES = 1, 2
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
_cut = re.compile(f"(?<=[^{BLANK}])(?={BLANK})")
_ODD = np.uint64(0x9E3779B97F4A7C15)


#: Longer words advance alone, by the same steps.
LONG_WORD = 64
LEARN_WORDS = 1 << 14


def _roll(state: np.ndarray, chars: np.ndarray) -> np.ndarray:
    """Substring hashes, one character longer."""
    x = state * _ODD + chars + np.uint64(1)
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


class Search:
    """Sorted hashes of all beginnings of pieces, and the steps that unigram and merge models have in common.

    Symbols are piece ids, or ``size`` + code point for characters without a piece.
    """

    def __init__(self, pieces: list[str], ids: list[int], size: int):
        self.size = size
        self.most = max(map(len, pieces))
        size = np.array(list(map(len, pieces)))
        chars = np.zeros((len(pieces), self.most), np.uint64)
        for i, p in enumerate(pieces):
            chars[i, : len(p)] = list(map(ord, p))
        state, begun = np.zeros(len(pieces), np.uint64), []
        for j in range(self.most):
            go = size > j
            state[go] = _roll(state[go], chars[go, j])
            begun.append(state[go])
        self.keys = np.unique(np.concatenate(begun))
        #: Piece (its place in the arguments) that each beginning is, or -1.
        self.piece = np.full(len(self.keys), -1, np.int64)
        at = np.searchsorted(self.keys, state)
        self.piece[at] = np.arange(len(pieces))
        if len(np.unique(at)) != len(pieces):
            raise ValueError("two pieces share a hash")
        self.ids = np.array(ids)

    def probe(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Whether each substring hash begins a piece, and the piece that it is (or -1)."""
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        begins = self.keys[at] == key
        return begins, np.where(begins, self.piece[at], -1)

    def __call__(self, words: list[str]) -> tuple[list[bytes], list[int]]:
        """Per word the symbols of its path (little-endian 32-bit), and which words hold characters without a piece."""
        out, foreign = [b""] * len(words), []
        by_length: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            by_length.setdefault(len(w), []).append(i)
        for n, rows in by_length.items():
            for a in range(0, len(rows) if n else 0, LEARN_WORDS):
                some = rows[a : a + LEARN_WORDS]
                chars = np.frombuffer("".join(map(words.__getitem__, some)).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(some), n).astype(np.uint64)
                if n <= LONG_WORD:
                    back, piece = self._advance(chars)
                    ends = self._ends(back)
                    flat, count = piece[ends], ends.sum(axis=1)
                else:
                    paths = [self._long(c) for c in chars]
                    flat, count = np.array([x for p in paths for x in p]), np.array(list(map(len, paths)))
                raw, last = flat.astype("<u4").tobytes(), np.cumsum(count)
                for i, e, k in zip(some, (4 * last).tolist(), (4 * count).tolist()):
                    out[i] = raw[e - k : e]
                strange = np.flatnonzero(flat >= self.size)
                foreign += [some[j] for j in np.unique(np.searchsorted(last, strange, "right")).tolist()]
        return out, foreign

    @staticmethod
    def _ends(back: np.ndarray) -> np.ndarray:
        """Where the pieces of each word's path end: back-pointers of all words are followed at once."""
        ends = np.zeros(back.shape, bool)
        row, at = np.arange(len(back)), np.full(len(back), back.shape[1] - 1)
        while len(row):
            ends[row, at] = True
            at = back[row, at]
            row, at = row[at > 0], at[at > 0]
        return ends

    def _symbols(self, piece: np.ndarray, char: np.ndarray) -> np.ndarray:
        return np.where(piece >= 0, self.ids[piece], self.size + char.astype(np.int64))

    def _steps(self, chars: np.ndarray):
        """For every end the substrings that end there and are pieces or single characters: (end, word, start,
        piece or -1), earlier starts first.  Substrings that begin no piece are not followed any further."""
        rows, n = chars.shape
        row, start, state = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
        for end in range(1, n + 1):
            row, start = np.concatenate((row, np.arange(rows))), np.concatenate((start, np.full(rows, end - 1)))
            state = _roll(np.concatenate((state, np.zeros(rows, np.uint64))), chars[row, end - 1])
            begins, piece = self.probe(state)
            some = np.flatnonzero((piece >= 0) | (start == end - 1))
            yield end, row[some], start[some], piece[some]
            row, start, state = row[begins], start[begins], state[begins]

    def _hits(self, chars: np.ndarray) -> np.ndarray:
        """Of one long word: the piece that the substring from each start (row) of each length (column) - 1 is."""
        n = len(chars)
        out, state = np.full((n, self.most), -1, np.int64), np.zeros(n, np.uint64)
        for j in range(min(self.most, n)):
            state = _roll(state[: n - j], chars[j:])
            out[: n - j, j] = self.probe(state)[1]
        return out

    @staticmethod
    def _trace(back: list[int], piece: list[int]) -> list[int]:
        path, end = [], len(back) - 1
        while end:
            path.append(piece[end])
            end = back[end]
        return path[::-1]


class Viterbi(Search):
    """Best-scoring segmentation of words into pieces; characters without a piece have the score of unknown ones."""

    def __init__(self, pieces: list[str], scores: list[float], ids: list[int], unknown_score: float, size: int):
        super().__init__(pieces, ids, size)
        self.scores, self.unknown = np.array(scores, np.float32), np.float32(unknown_score)

    def _advance(self, chars: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        rows, n = chars.shape
        best = np.full((rows, n + 1), -np.inf, np.float32)
        best[:, 0] = 0
        back, piece = np.zeros((rows, n + 1), np.int64), np.full((rows, n + 1), -1, np.int64)
        for end, row, start, at in self._steps(chars):
            score = best[row, start] + np.where(at >= 0, self.scores[at], self.unknown)
            np.maximum.at(best[:, end], row, score)
            won = np.flatnonzero(score == best[row, end])[::-1]  # of equal scores the earliest start, written last, stays
            back[row[won], end] = start[won]
            piece[row[won], end] = self._symbols(at[won], chars[row[won], start[won]])
        return back, piece

    def _long(self, chars: np.ndarray) -> list[int]:
        n, hits = len(chars), self._hits(chars)
        best, back, piece = [np.float32(0)] + [np.float32(-np.inf)] * n, [0] * (n + 1), [-1] * (n + 1)
        for s in range(n):
            row = hits[s].tolist()
            for j, at in enumerate(row[: n - s]):
                if at < 0 and j:
                    continue
                score = best[s] + (self.scores[at] if at >= 0 else self.unknown)
                if score > best[s + j + 1]:
                    best[s + j + 1], back[s + j + 1], piece[s + j + 1] = score, s, int(self.ids[at]) if at >= 0 else self.size + int(chars[s])
        return self._trace(back, piece)


class MergeSearch(Search):
    """The one path on which all neighbours may stand side by side, for a model of merges."""

    def __init__(self, pieces: list[str], ids: list[int], table: PairTable, rank: np.ndarray, symbol: dict[str, int], size: int):
        self.table = table
        lengths = np.array(list(map(len, pieces)))
        flat = np.array([symbol[c] for p in pieces for c in p])
        last = np.full((len(pieces), 2), -1, np.int64)
        _, left = merge(table, flat, lengths, last)
        # a piece that its own merges do not make never occurs
        made = np.flatnonzero(left == 1)
        super().__init__([pieces[i] for i in made], [ids[i] for i in made], size)
        self.rank = np.full(size + 0x110000, -1, np.int64)
        self.parts = np.full((size, 2), -1, np.int64)
        own, whole = np.array(ids)[made], lengths[made] > 1
        self.parts[own] = last[made]
        self.rank[own[whole]] = rank[own[whole]]
        late = self.rank[np.maximum(self.parts[own[whole]], 0)].max(axis=1) > self.rank[own[whole]]
        if late.any():
            raise NotImplementedError("a piece of this model ranks before its parts")
        self.known: dict[tuple[int, int], bool] = {}

    def neighbours(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether merging the text of both symbols ends with just these two."""
        ok, now = np.ones(len(a), bool), np.arange(len(a))
        a, b, limit = a.copy(), b.copy(), np.full(len(a), NO_RANK)
        while len(now):
            across, _ = self.table.find(a, b)
            early = across < limit
            ok[now[early]] = False
            ra, rb = self.rank[a], self.rank[b]
            go = ~early & (np.maximum(ra, rb) >= 0)
            now, a, b, ra, rb = now[go], a[go], b[go], ra[go], rb[go]
            # of equal merges the left one comes first, so the right one is undone first
            first = ra > rb
            limit = np.where(first, ra, rb + 1)
            a[first], b[~first] = self.parts[a[first], 1], self.parts[b[~first], 0]
        return ok

    def _advance(self, chars: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        rows, n = chars.shape
        back, piece = np.zeros((rows, n + 1), np.int64), np.zeros((rows, n + 1), np.int64)
        for end, row, start, at in self._steps(chars):
            symbol = self._symbols(at, chars[row, start])
            # equal pairs of neighbours are judged once
            pair, which = np.unique(piece[row, start] << 32 | symbol, return_inverse=True)
            ok = (start == 0) | self.neighbours(pair >> 32, pair & 0xFFFFFFFF)[which]
            back[row[ok], end], piece[row[ok], end] = start[ok], symbol[ok]
        return back, piece

    def _long(self, chars: np.ndarray) -> list[int]:
        n, hits = len(chars), self._hits(chars)
        back, piece = [0] * (n + 1), [-1] * (n + 1)
        for end in range(1, n + 1):
            for s in range(max(0, end - self.most), end):
                at = int(hits[s, end - s - 1])
                if at < 0 and end - s > 1:
                    continue
                symbol = int(self.ids[at]) if at >= 0 else self.size + int(chars[s])
                pair = (piece[s], symbol)
                if s and pair not in self.known:
                    if len(self.known) > CACHE_WORDS:
                        self.known.clear()
                    self.known[pair] = bool(self.neighbours(np.array([pair[0]]), np.array([pair[1]]))[0])
                if not s or self.known[pair]:
                    back[end], piece[end] = s, symbol
                    break
        return self._trace(back, piece)


class Pieces(_Remembered):
    """Ids, counts and texts of one ``.model`` file, equal to the library's."""

    def __init__(self, name: str):
        super().__init__()
        from sentencepiece import sentencepiece_model_pb2

        self.path = place(name)
        model = sentencepiece_model_pb2.ModelProto()
        with open(self.path, "rb") as f:
            model.ParseFromString(f.read())
        rule = model.normalizer_spec
        self.kind, self.prefix = model.trainer_spec.model_type, rule.add_dummy_prefix
        types = [p.type for p in model.pieces]
        texts = [p.piece for p in model.pieces]
        self.exact = (
            self.kind in (UNIGRAM, MERGES) and not rule.precompiled_charsmap and not rule.remove_extra_whitespaces and rule.escape_whitespaces
            and not {USER, UNUSED} & set(types) and not model.trainer_spec.treat_whitespace_as_suffix
            and all(BLANK not in t.lstrip(BLANK) for t in texts)
        )
        if not self.exact:
            raise NotImplementedError("this model normalises its input or defines symbols of its own; use the library")
        self.unknown = types.index(UNKNOWN)
        self.bytes = {int(t[3:5], 16): i for i, (t, k) in enumerate(zip(texts, types)) if k == BYTE}
        normal = [i for i, k in enumerate(types) if k == NORMAL]
        self.vocab = {texts[i]: i for i in normal}
        self.size = len(texts)
        shown = [bytes([int(t[3:5], 16)]) if k == BYTE else b" \xe2\x81\x87 " if k == UNKNOWN else b"" if k == CONTROL else t.replace(BLANK, " ").encode() for t, k in zip(texts, types)]
        self.shown, self.is_byte = shown, np.array([k == BYTE for k in types])
        self.shown_len = np.array(list(map(len, shown)))
        self.shown_flat = np.frombuffer(b"".join(shown), np.uint8)
        scores = [model.pieces[i].score for i in normal]
        if self.kind == UNIGRAM:
            self.search = Viterbi([texts[i] for i in normal], scores, normal, min(scores) - 10.0, self.size)
            return
        level = {s: r for r, s in enumerate(sorted(set(scores), reverse=True))}
        self.symbol = dict(self.vocab)
        for t in self.vocab:
            for c in t:
                self.symbol.setdefault(c, self.size + ord(c))
        rows = [(self.symbol[t[:j]], self.symbol[t[j:]], level[s], self.vocab[t]) for t, s in zip((texts[i] for i in normal), scores) for j in range(1, len(t)) if t[:j] in self.symbol and t[j:] in self.symbol]
        self.table = PairTable(*map(np.array, zip(*rows)))
        rank = np.full(self.size, -1, np.int64)
        rank[normal] = [level[x] for x in scores]
        self.search = MergeSearch([texts[i] for i in normal], normal, self.table, rank, self.symbol, self.size)

    def _fallback(self, text: str) -> list[int]:
        return [self.bytes[b] for b in text.encode()] if self.bytes else [self.unknown]

    def _with_foreign(self, symbols: list[int]) -> bytes:
        """Characters without a piece become their bytes, or one unknown piece a run."""
        ids, bad = [], ""
        for s in [*symbols, None]:
            if s is not None and s >= self.size:
                bad += chr(s - self.size)
                continue
            if bad:
                ids += self._fallback(bad)
                bad = ""
            if s is not None:
                ids.append(s)
        return np.array(ids, "<u4").tobytes()

    def learn(self, words: list[str]) -> list[bytes]:
        out, foreign = self.search(words)
        for i in foreign:
            out[i] = self._with_foreign(np.frombuffer(out[i], "<u4").tolist())
        return out

    def encode_bytes(self, texts: list[str | None]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text."""
        words, ends = [], []
        for t in texts:
            if t:
                t = t.replace(" ", BLANK)
                words += _cut.split(BLANK + t if self.prefix else t)
            ends.append(len(words))
        got = self.values(words)
        return [b"".join(got[a:b]) for a, b in zip([0, *ends], ends)]

    def encode(self, texts: list[str | None]) -> list[list[int]]:
        return [np.frombuffer(b, "<u4").tolist() for b in self.encode_bytes(texts)]

    def count(self, texts: list[str | None]) -> list[int]:
        return [len(b) // 4 for b in self.encode_bytes(texts)]

    def decode_bytes(self, ids: bytes) -> str:
        """Text of an id string; bytes that are no UTF-8 become U+FFFD, as in the library."""
        ids = np.frombuffer(ids, "<u4").astype(np.int64)
        n = self.shown_len[ids]
        first = (np.cumsum(self.shown_len) - self.shown_len)[ids]
        at = np.repeat(first - (np.cumsum(n) - n), n) + np.arange(n.sum())
        text = self.shown_flat[at].tobytes().decode("utf-8", "replace")
        return text[1:] if self.prefix and text.startswith(" ") and len(ids) and not self.is_byte[ids[0]] else text


@functools.cache
def _pieces(name: str) -> Pieces:
    return Pieces(name)


def encode(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", model: str = "piece_bpe_32k.model") -> DataFrame:
    """``(doc_id, ids)``: ids as little-endian unsigned 32-bit bytes; a null or empty text has none.

    Map-only; repeated rows and null ids stay as they are; an empty table gives an empty result.
    """

    def run(batches):
        for batch in batches:
            for part in slices(batch, "text"):
                got = _pieces(model).encode_bytes(part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(got, pa.binary())], ["doc_id", "ids"])

    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, ids binary")


def decode(ids: DataFrame, *, id_col: str = "doc_id", ids_col: str = "ids", model: str = "piece_bpe_32k.model") -> DataFrame:
    """``(doc_id, text)`` of id strings; null gives the empty text.

    Map-only; repeated rows and null ids stay as they are; an empty table gives an empty result; other columns
    are not read.  An id outside the model stops the job.
    """

    def run(batches):
        for batch in batches:
            got = [_pieces(model).decode_bytes(b or b"") for b in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(got, pa.string())], ["doc_id", "text"])

    rows = ids.select(F.col(id_col).alias("doc_id"), F.col(ids_col).alias("ids"))
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, text string")


def round_trip(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", model: str = "piece_bpe_32k.model") -> DataFrame:
    """Per row: number and CRC-32 of the ids, and whether decoding them gives the text back; one pass."""

    def run(batches):
        for batch in batches:
            for part in slices(batch, "text"):
                texts, tok = part.column("text").to_pylist(), _pieces(model)
                got = tok.encode_bytes(texts)
                cols = [pa.array([len(b) // 4 for b in got], pa.int64()), pa.array([zlib.crc32(b) for b in got], pa.int64()), pa.array([tok.decode_bytes(b) == (t or "") for b, t in zip(got, texts)], pa.bool_())]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *cols], ["doc_id", "n_tokens", "ids_crc32", "round_trip"])

    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, n_tokens long, ids_crc32 long, round_trip boolean")
