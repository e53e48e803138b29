"""Exact token counts at every prefix of a text, for byte-level byte-pair tokenizers.

Of all tokens that end at a byte of a pre-token exactly one is the last token of that prefix's encoding: the one which
byte-pair merging leaves apart from the last token of the prefix before it. So one pass over a pre-token gives the
count at each of its prefixes, and a text's counts follow from those of its pre-tokens. Truncation and budget
questions are then look-ups in the text's table, without encoding anything again.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import text_of
from .words import Cache, byte_letters, word_ids

_BLANKS = re.compile(r"\s{2,}")
_SHORT = {"'re", "'ve", "'ll"}


class PrefixCounts(Cache):
    """Pre-token -> counts at its prefixes of 1, 2, ... code points."""

    def __init__(self, path: str):
        super().__init__(450_000)
        self.words = word_ids(path)
        told = json.loads(self.words.library.to_str())
        if told["model"]["type"] != "BPE" or told["normalizer"] is not None or (told["pre_tokenizer"] or {}).get("type") != "ByteLevel":
            raise ValueError("prefix counts are for byte-level byte-pair tokenizers without a normalizer")
        self.vocab = frozenset(told["model"]["vocab"])
        self.rank = {tuple(m if isinstance(m, list) else m.split(" ")): i for i, m in enumerate(told["model"]["merges"])}
        self.longest = max(map(len, self.vocab))
        self.letters = byte_letters()
        self.table_of_bytes = {i: c for i, c in enumerate(self.letters)}
        self.halves = {a + b: (a, b) for a, b in self.rank}
        if len(self.halves) != len(self.rank):
            raise ValueError("two merges give the same token")
        self.token = ["", *sorted(self.vocab)]
        self.number = {t: i for i, t in enumerate(self.token) if t}
        self.apart: dict[int, bool] = {}  # of two tokens' numbers
        #: Tokens that merging never gives; they have no place in an encoding.
        self.unreachable = {t for t in self.vocab if len(t) > 1 and (t not in self.halves or self.merged(t) != [t])}

    def merged(self, letters: str) -> list[str]:
        """Plain byte-pair merging of a short string."""
        parts, rank = list(letters), self.rank
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: rank.get((parts[i], parts[i + 1]), 1 << 60))
            if (parts[best], parts[best + 1]) not in rank:
                break
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        return parts

    def stays_apart(self, a: str, b: str) -> bool:
        """Whether merging the letters of a + b gives a, b again.

        Undo the merges of a and b from the last one back. Whenever the pieces that then meet at the border form a
        merge of a lower rank than the merges that took them in, merging would have crossed the border.
        """
        rank, halves, late = self.rank, self.halves, 1 << 60
        x, y, x_until, y_until = a, b, late, late
        while x:
            r = rank.get((x, y))
            if r is not None and r < x_until and r <= y_until:
                return False
            x_born, y_born = rank.get(halves.get(x), -1), rank.get(halves.get(y), -1)
            if x_born < 0 and y_born < 0:
                return True
            if x_born > y_born:
                x, x_until = halves[x][1], x_born
            else:
                y, y_until = halves[y][0], y_born
        return b not in self.unreachable

    def by_byte(self, raw: bytes) -> list[int]:
        """Counts at the prefixes of 0, 1, ... bytes of one pre-token."""
        letters = raw.decode("latin-1").translate(self.table_of_bytes)
        last, counts = [0], [0]
        number, known, longest = self.number.get, self.apart, self.longest
        if len(known) > 1_200_000:
            known.clear()
        for end in range(1, len(letters) + 1):
            for start in range(end - longest if end > longest else 0, end):
                token = number(letters[start:end])
                if token:
                    pair = last[start] << 20 | token
                    fits = known.get(pair)
                    if fits is None:
                        fits = known[pair] = self.stays_apart(self.token[last[start]], self.token[token])
                    if fits:
                        last.append(token)
                        counts.append(counts[start] + 1)
                        break
            else:
                raise ValueError("no token ends here; the vocabulary lacks single bytes")
        return counts

    def __missing__(self, word: str) -> np.ndarray:
        self.room()
        got = self.older.get(word)
        if got is not None:
            self[word] = got
            return got
        raw = word.encode()
        counts = self.by_byte(raw)
        if len(raw) != len(word):
            counts = [counts[e] for e in accumulate((len(c.encode()) for c in word), initial=0)]
        got = np.array(counts[1:], np.int32)
        if word in _SHORT:  # cut before its last letter it's two pre-tokens, a mark and a letter
            got[1] = 2
        if len(word) < 64:
            self[word] = got
        return got

    def ordinary(self, text: str) -> np.ndarray:
        """The table of a text without special strings."""
        if self.words.plain(text):
            found = self.words.split(text)
        else:
            found = [text[a:b] for _, (a, b) in self.words.library.pre_tokenizer.pre_tokenize_str(text)]
        tables = list(map(self.__getitem__, found))
        if not tables:
            return np.zeros(1, np.int32)
        sizes = np.fromiter(map(len, tables), np.int64, len(tables))
        flat = np.concatenate([np.zeros(1, np.int32), *tables])
        ends = np.cumsum(sizes)
        before = np.concatenate([[0], np.cumsum(flat[ends])[:-1]])
        flat[1:] += np.repeat(before, sizes).astype(np.int32)
        for run in _BLANKS.finditer(text):  # a prefix that ends in a run of blanks has the run as one pre-token
            flat[run.start() + 1 : run.end() + 1] = flat[run.start()] + self[run.group()]
        return flat

    def table(self, text: str) -> np.ndarray:
        """Tokens of text[:i] for i = 0 .. len(text), special strings read as the library does by default."""
        specials = [s for s in self.words.specials if s in text]
        if not specials:
            return self.ordinary(text)
        out, base, at = [np.zeros(1, np.int32)], 0, 0
        for hit in re.finditer("|".join(map(re.escape, sorted(specials, key=len, reverse=True))), text):
            part = text[at : hit.start()]
            own = self.ordinary(part)
            inside = [self.ordinary(part + hit.group()[:j])[-1] for j in range(1, len(hit.group()))]
            out += [own[1:] + base, np.array([*inside, own[-1] + 1], np.int32) + base]
            base, at = base + int(own[-1]) + 1, hit.end()
        out.append(self.ordinary(text[at:])[1:] + base)
        return np.concatenate(out)


@lru_cache(maxsize=2)
def prefix_counts(path: str) -> PrefixCounts:
    return PrefixCounts(path)


def longest_prefix(table: np.ndarray, budget: int) -> int:
    """The most code points that encode to at most ``budget`` tokens (counts may fall from one prefix to the next)."""
    return int(np.flatnonzero(table <= budget)[-1])


def prefix_token_counts(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id and ``counts``, the tokens of each prefix of 0, 1, ... code points; null and empty texts: [0]."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = prefix_counts(tokenizer_path)
        for batch in batches:
            tables = [known.table(t) for t in batch.column(1).to_pylist()]
            ends = np.cumsum([0, *map(len, tables)]).astype(np.int32)
            flat = np.concatenate([np.zeros(0, np.int32), *tables])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(ends, flat)], names=["doc_id", "counts"])

    return text_of(docs).mapInArrow(run, "doc_id long, counts array<int>")


def token_counts(docs: DataFrame, tokenizer_path: str, limit: int = 512) -> DataFrame:
    """Per document n_bytes, n_tokens, over_limit and limit_chars, the longest prefix of at most ``limit`` tokens.

    All are read off the table of prefix counts. Null and empty texts have 0 tokens; repeated rows are counted each.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = prefix_counts(tokenizer_path)
        for batch in batches:
            size, count, most = [], [], []
            for text in batch.column(1).to_pylist():
                table = known.table(text)
                size.append(len(text.encode()))
                count.append(int(table[-1]))
                most.append(len(text) if table[-1] <= limit else longest_prefix(table, limit))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(size, pa.int64()), pa.array(count, pa.int64()), pa.array([c > limit for c in count], pa.bool_()), pa.array(most, pa.int64())],
                names=["doc_id", "n_bytes", "n_tokens", "over_limit", "limit_chars"],
            )

    return text_of(docs).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean, limit_chars long")
