"""Token ids and token counts of the two byte-level vocabularies, by rank-synchronous merging.

Texts are cut into white-space words (or words with their leading blank); each distinct word is
merged once per batch and remembered in a first-come cache of bounded size.  Words with characters on
which the split or the normalisation could differ from the library's (special strings, combining marks,
scripts that normalisation changes, characters beyond the first plane) are given to the library one by
one; a whole text goes there only for control characters of which it is disputed whether they are blanks.
"""

from __future__ import annotations

import functools
import itertools
import json
import re

import numpy as np
import regex

from nearkeys.llm.merging import PairTable, merge

CACHE_WORDS = 400_000

# The pre-token patterns of the two public vocabularies.
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
BYTE_PATTERN = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

# A private-use character parts the words of one batch; texts that hold it go to the library.
PART = "\ue000"
_word_unsafe = re.compile(r"[^\t\n\r\x20-\x7e\xa0-ɏ‐-‧€]")
_byte_unsafe = re.compile(r"[\x1c-\x1f\x85\ud800-\udfff\U00010000-\U0010ffff\ue000]")
#: What may stand for a blank in one engine and not in the other, so that words cannot be told apart.
_disputed = re.compile(r"[\x1c-\x1f\x85\ud800-\udfff]")
_byte_odd = re.compile(r"[\U00010000-\U0010ffff\ue000]|<\|")
_word_odd = re.compile(r"[^\t\n\r\x20-\x7e\xa0-ɏ‐-‧€]|<\|")
_loose_blank = re.compile(r" \s|[^\S ] ")


def place(name: str) -> str:
    """File of a public tokenizer, looked up where the code runs."""
    if "/" in name:
        return name
    from nearkeys import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(rest)) for b in range(256)]


class Vocabulary:
    """Merge table of a ``.json`` byte-level model; symbols are vocabulary ids."""

    def __init__(self, path: str):
        model = json.load(open(path, encoding="utf-8"))["model"]
        vocab, suffix = model["vocab"], model["end_of_word_suffix"] or ""
        pairs = [p if isinstance(p, list) else p.split(" ") for p in model["merges"]]
        left, right, made = (np.array(x) for x in zip(*((vocab[a], vocab[b], vocab[a + b]) for a, b in pairs)))
        self.table = PairTable(left, right, np.arange(len(pairs)), made)
        chars = byte_alphabet()
        self.start = np.array([vocab[c] for c in chars])
        self.end = np.array([vocab[c + suffix] for c in chars])

    def encode(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of non-empty byte strings, flat, and how many each has."""
        lengths = np.fromiter(map(len, pieces), np.int64, len(pieces))
        flat = np.frombuffer(b"".join(pieces), np.uint8)
        symbols = self.start[flat]
        ends = np.cumsum(lengths) - 1
        symbols[ends] = self.end[flat[ends]]
        return merge(self.table, symbols, lengths)


@functools.cache
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)


@functools.cache
def library(path: str):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def _plain(text: str, unsafe: re.Pattern) -> bool:
    """Whether the fast path surely gives the library's result."""
    if "<|" in text:
        return False
    try:
        text.encode("latin-1")
        return not ("\x1c" in text or "\x1d" in text or "\x1e" in text or "\x1f" in text or "\x85" in text)
    except UnicodeEncodeError:
        return not unsafe.search(text)


class _Remembered:
    """Values of words: from a first-come cache of bounded size, or learned for the batch."""

    def __init__(self):
        self.cache: dict[str, bytes] = {}

    def values(self, words: list[str]) -> list[bytes]:
        got = list(map(self.cache.get, words))
        if None in got:
            miss = [i for i, v in enumerate(got) if v is None]
            new = list({words[i] for i in miss})
            learned = dict(zip(new, self.learn(new), strict=True))
            for i in miss:
                got[i] = learned[words[i]]
            if len(self.cache) + len(learned) <= CACHE_WORDS:
                self.cache.update(learned)
        return got


class WordIds(_Remembered):
    """Ids of whole texts for the lower-casing word vocabulary, as little-endian unsigned 32-bit bytes."""

    MARK = b"\xff\xff\xff\xff"

    def __init__(self, name: str):
        super().__init__()
        self.path = place(name)
        self.vocabulary = vocabulary(self.path)
        self.split = regex.compile(WORD_PATTERN.replace("[^", "[^" + PART) + "|" + PART).findall

    def learn(self, words: list[str]) -> list[bytes]:
        odd = [w for w in words if _word_odd.search(w)]
        if odd:
            # white space has no ids, so a word's are the same alone and in its text
            own = {w: np.array(e.ids, "<u4").tobytes() for w, e in zip(odd, library(self.path).encode_batch(odd, add_special_tokens=False))}
            rest = [w for w in words if w not in own]
            own |= zip(rest, self.learn(rest))
            return [own[w] for w in words]
        if not words:
            return []
        pieces = self.split(PART.join(words).lower())
        distinct = set(pieces)
        distinct.discard(PART)
        distinct = list(distinct)
        got = {PART: self.MARK}
        if distinct:
            ids, n = self.vocabulary.encode(list(map(str.encode, distinct)))
            raw, ends, size = ids.astype("<u4").tobytes(), (np.cumsum(n) * 4).tolist(), (n * 4).tolist()
            got |= {p: raw[e - k : e] for p, e, k in zip(distinct, ends, size)}
        return b"".join(map(got.__getitem__, pieces)).split(self.MARK)

    def __call__(self, texts: list[str | None]) -> list[bytes]:
        out: list = [b""] * len(texts)
        words, ends = [], []
        for i, t in enumerate(texts):
            if not t:
                continue
            if _plain(t, _word_unsafe) or not _disputed.search(t):
                words += t.split()
                ends.append((i, len(words)))
            else:
                ids = library(self.path).encode(t, add_special_tokens=False).ids
                out[i] = np.array(ids, dtype="<u4").tobytes()
        got, start = self.values(words), 0
        for i, end in ends:
            out[i] = b"".join(got[start:end])
            start = end
        return out


class _Counts(_Remembered):
    """Token counts of words that stand after ``lead``; a count is kept as a byte string that long."""

    def __init__(self, path: str, lead: str):
        super().__init__()
        self.path, self.vocabulary, self.lead = path, vocabulary(path), lead
        # the mark between words ends a text: no piece holds it and blanks before it see an end
        pattern = BYTE_PATTERN.replace(r"[^\s\p{L}\p{N}]", r"[^\s\p{L}\p{N}" + PART + "]").replace(r"(?!\S)", rf"(?![^\s{PART}])")
        self.split = regex.compile(pattern + "|" + PART).findall

    def learn(self, words: list[str]) -> list[int]:
        odd = [w for w in words if _byte_odd.search(w)]
        if odd:
            own = {w: len(e.ids) for w, e in zip(odd, library(self.path).encode_batch([self.lead + w for w in odd], add_special_tokens=False))}
            rest = [w for w in words if w not in own]
            own |= zip(rest, self.learn(rest))
            return [own[w] for w in words]
        if not words:
            return []
        pieces = self.split(self.lead + (PART + self.lead).join(words))
        distinct = set(pieces)
        distinct.discard(PART)
        distinct = list(distinct)
        got = {PART: b"|"}
        if distinct:
            _, n = self.vocabulary.encode(list(map(str.encode, distinct)))
            got |= {p: b"." * k for p, k in zip(distinct, n.tolist())}
        return list(map(len, b"".join(map(got.__getitem__, pieces)).split(b"|")))


class ByteCounts:
    """Token counts of whole texts for the byte-level vocabulary."""

    def __init__(self, name: str):
        self.path = place(name)
        self.split = regex.compile(BYTE_PATTERN).findall
        self.first = _Counts(self.path, "")
        self.after_blank = _Counts(self.path, " ")

    def __call__(self, texts: list[str | None]) -> list[int]:
        out = [0] * len(texts)
        words, ends, heads, at = [], [], [], []
        for i, t in enumerate(texts):
            if not t:
                continue
            # a single blank before a word always belongs to it, so its tokens are the same alone and in the text
            plain = _plain(t, _byte_unsafe)
            if not plain and (_disputed.search(t) or _loose_blank.search(t)):
                out[i] = len(library(self.path).encode(t, add_special_tokens=False).ids)
            elif plain and _loose_blank.search(t):
                pieces = self.split(t)
                heads += pieces
                at += itertools.repeat(i, len(pieces))
            else:
                head, *rest = t.split(" ")
                heads.append(head)
                at.append(i)
                words += rest
                ends.append((i, len(words)))
        for i, n in zip(at, self.first.values(heads)):
            out[i] += n
        got, start = self.after_blank.values(words), 0
        for i, end in ends:
            out[i] += sum(got[start:end])
            start = end
        return out
