"""Ids of whole texts, exactly as the public tokenizer library gives them, from a cache of pre-tokens.

A byte-pair tokenizer encodes each pre-token by itself, so the ids of a text are those of its pre-tokens in a row.
Most pre-tokens repeat; each worker keeps the ids of those it has met. Texts with characters outside a set on which
all regular-expression engines agree, and texts that may hold special strings, go to the library whole.
"""

from __future__ import annotations

import json
import re
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Characters for which Python's classes and the library's agree (letters, digits 0-9, marks, blanks).
_PLAIN = re.compile("[\t\n\r -~ -±´-¸º»¿-įı-ɏ]*")
_LETTER = "[^\\W\\d_]"
_MARK = "[^\\s0-9A-Za-zªµºÀ-ÖØ-öø-ɏ]"
#: The two split rules, as the tokenizers' files state them, in Python's classes.
_SPLITS = {
    "bytes": re.compile(f"'(?:[stmd]|re|ve|ll)| ?{_LETTER}+| ?[0-9]+| ?{_MARK}+|\\s+(?!\\S)|\\s+"),
    "words": re.compile(f"'(?:[stmd]|re|ve|ll)|{_LETTER}+|[0-9]|{_MARK}+"),
}

#: Texts that the cuts below hold for: no apostrophe, which begins pre-tokens of its own, no control, no other blank.
_EASY = "^[\t\n\r !-&(-~\u00a1-±´-¸º»¿-įı-ɏ]*$"
_MARKS = r"[^\p{L}0-9\s\x1f]"
#: Replacements that put a border between byte-level pre-tokens: each has one character on either side of a border, so none hides another.
_CUTS = [
    (rf"(\p{{L}})({_MARKS}|[0-9])", "\\1\x1f\\2"), (rf"({_MARKS}|[0-9])(\p{{L}})", "\\1\x1f\\2"),
    (rf"([0-9])({_MARKS})", "\\1\x1f\\2"), (rf"({_MARKS})([0-9])", "\\1\x1f\\2"),
    # of a run of blanks the last one is apart: it begins the next pre-token if it is a space
    (r"([ \t\n\r]*) ([^ \t\n\r])", "\x1f\\1\x1f \\2"), (r"([ \t\n\r]*)([\t\n\r])([^ \t\n\r\x1f])", "\x1f\\1\x1f\\2\x1f\\3"),
    (r"([^ \t\n\r\x1f])([ \t\n\r]+)$", "\\1\x1f\\2"),
]

_BLANK, _ALPHA, _DIGIT, _SIGN = range(4)
#: Class of each byte of an easy text; the bytes of longer characters count as letters (``_classes`` knows the others).
_KINDS = np.array([_BLANK if chr(b) in "\t\n\r " else _DIGIT if chr(b) in "0123456789" else _ALPHA if b > 127 or chr(b).isalpha() else _SIGN for b in range(256)], np.uint8)


def _classes(data: np.ndarray) -> np.ndarray:
    """Class of each byte of easy texts in lower case. Of U+00A1 to U+00BF all but ª, µ and º are signs, of the later ones × and ÷ only."""
    kinds = _KINDS[data]
    for first, listed, signs in ((0xC2, (0xAA, 0xB5, 0xBA), False), (0xC3, (0x97, 0xB7), True)):
        at = np.flatnonzero(data == first)
        at = at[np.isin(data[at + 1], listed) == signs]
        kinds[at] = kinds[at + 1] = _SIGN
    return kinds


def _word_tokens(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Pre-tokens of easy texts by the split rule for words, and where each text's begin and end among them."""
    bounds = np.frombuffer(texts.buffers()[1], np.int32, len(texts) + 1, 4 * texts.offset) if len(texts) else np.zeros(1, np.int32)
    if bounds[-1] == bounds[0]:
        return pa.array([], pa.string()), np.zeros(len(bounds), np.int64)
    data = np.frombuffer(texts.buffers()[2], np.uint8, bounds[-1] - bounds[0], bounds[0])
    bounds = bounds - bounds[0]
    kinds = _classes(data)
    begins = kinds == _DIGIT  # each digit is one, of other bytes each run of a class inside a text
    begins[1:] |= kinds[1:] != kinds[:-1]
    begins[bounds[bounds < len(data)]] = True
    shown = kinds != _BLANK
    begins &= shown
    starts = np.flatnonzero(begins[shown])
    tokens = pa.StringArray.from_buffers(len(starts), pa.py_buffer(np.append(starts, np.count_nonzero(shown)).astype(np.int32)), pa.py_buffer(data[shown]))
    return tokens, np.searchsorted(np.flatnonzero(begins), bounds)


def byte_letters() -> list[str]:
    """The letter for each byte in byte-level vocabularies: printable Latin-1 bytes stand for themselves, the others, in order, for the code points from 256."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


_BYTE_LETTERS = dict(enumerate(byte_letters()))


class Cache(dict):
    """A bounded dict: a full generation is set aside and asked before anything is worked out again."""

    def __init__(self, most: int):
        super().__init__()
        self.most = most
        self.older: dict = {}

    def room(self) -> None:
        """Call before adding an entry."""
        if len(self) > self.most:
            self.older = dict(self)
            self.clear()


class WordIds(Cache):
    """Pre-token -> its ids as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        super().__init__(500_000)
        self.library = Tokenizer.from_file(path)
        told = json.loads(self.library.to_str())
        kinds = json.dumps([told["normalizer"], told["pre_tokenizer"]], sort_keys=True)
        first = told["pre_tokenizer"] or {}
        self.kind = ""
        if told["model"]["type"] == "BPE" and not told["model"].get("ignore_merges"):
            if told["normalizer"] is None and first.get("type") == "ByteLevel" and first["use_regex"] and not first["add_prefix_space"]:
                self.kind = "bytes"
            elif "Lowercase" in kinds and "\\\\p{L}]+|[\\\\p{N}]|[^\\\\s\\\\p{L}\\\\p{N}]+" in kinds and '"Removed"' in kinds:
                self.kind = "words"
        self.model = self.library.model
        self.specials = [x["content"] for x in told["added_tokens"]]
        self.split = _SPLITS[self.kind].findall if self.kind else None
        self[""] = b""

    def room(self) -> None:
        super().room()
        self[""] = b""

    def __missing__(self, word: str) -> bytes:
        if len(self) > self.most:
            self.room()
        got = self.older.get(word) or self.merged(word)
        if len(word) < 64:
            self[word] = got
        return got

    def merged(self, word: str) -> bytes:
        """Ids of one pre-token, by the model alone: nothing is left to normalize or split."""
        if not self.kind:
            return self.whole(word)
        if not (word.isascii() and word.isprintable() and " " not in word):  # else each byte stands for itself
            word = word.encode().decode("latin-1").translate(_BYTE_LETTERS)
        return array("I", [t.id for t in self.model.tokenize(word)]).tobytes()

    def whole(self, text: str) -> bytes:
        return array("I", self.library.encode(text, add_special_tokens=False).ids).tobytes()

    def plain(self, text: str) -> bool:
        """Whether the split rules above hold for the text."""
        return bool(self.kind) and _PLAIN.fullmatch(text) is not None and not any(s in text for s in self.specials)

    def ids(self, text: str) -> bytes:
        """Ids of one whole text."""
        if not self.plain(text):
            return self.whole(text)
        return b"".join(map(self.__getitem__, self.split(text.lower() if self.kind == "words" else text)))

    def many(self, texts: pa.Array) -> list[np.ndarray]:
        """Ids of each text, as unsigned 32-bit integers; no nulls.

        Texts without apostrophes and odd characters are cut at the borders of their pre-tokens all at once, their
        distinct pre-tokens looked up once, and the ids put in place by index.
        """
        if not self.kind:
            return [np.frombuffer(self.whole(t), "<u4") for t in texts.to_pylist()]
        easy = pc.match_substring_regex(texts, _EASY)
        for special in self.specials:
            easy = pc.and_not(easy, pc.match_substring(texts, special))
        cut = texts.filter(easy)
        if self.kind == "words":
            tokens, bounds = _word_tokens(pc.utf8_lower(cut).cast(pa.string()))
        else:
            for pattern, into in _CUTS:
                cut = pc.replace_substring_regex(cut, pattern, into)
            parts = pc.split_pattern(cut, "\x1f")
            tokens, bounds = parts.flatten(), np.asarray(parts.offsets) - parts.offsets[0].as_py()
        coded = tokens.dictionary_encode()
        known = list(map(self.__getitem__, coded.dictionary.to_numpy(zero_copy_only=False).tolist()))
        _, ends, flat = pa.array(known, pa.large_binary()).take(coded.indices).buffers()
        ends = np.frombuffer(ends, np.int64, len(tokens) + 1) // 4 if len(tokens) else np.zeros(1, np.int64)
        flat = np.frombuffer(flat, "<u4", ends[-1]) if ends[-1] else np.zeros(0, "<u4")
        bounds = ends[bounds].tolist()
        found = iter([flat[a:b] for a, b in zip(bounds, bounds[1:], strict=False)])
        easy_ = easy.to_pylist()
        return [next(found) if e else np.frombuffer(self.ids(t.as_py()), "<u4") for e, t in zip(easy_, texts, strict=True)] if not all(easy_) else list(found)


def by_size(batch: pa.RecordBatch, most: int = 1 << 23) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose column 1, texts, comes to about ``most`` bytes each, or a single longer text."""
    ends = np.cumsum(np.asarray(pc.binary_length(batch.column(1))))
    at = 0
    while at < batch.num_rows:
        stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, "right")))
        yield batch.slice(at, stop - at)
        at = stop


@lru_cache(maxsize=4)
def word_ids(path: str) -> WordIds:
    return WordIds(path)
