"""N-best segmentation over a lattice of SentencePiece pieces, and its decoding.

A forward pass gives the best score of each prefix. A search from the end back takes these as its heuristic, which is
exact, so complete paths come out in falling order of score. Pieces never reach over the start of a word, so a text's
lattice falls apart into those of its words; a text's N best paths differ from the best one only at the words whose
second paths lose least.

A path's score is the sum of its pieces' log-probabilities. A model that has them is taken as it is. The file of a
byte-pair model has the places of its merges instead, and placeholders; as merges are made in the order of frequency,
the place gives each piece its share by Zipf's law. Nothing is trained.
"""

from __future__ import annotations

import heapq
import math
import re
import zlib
from array import array
from collections.abc import Callable, Iterator, Sequence
from functools import lru_cache
from operator import add
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_of
from .words import Cache, by_size

SPACE = "▁"
#: How far below the least piece a letter that no piece covers scores.
_UNKNOWN = 10.0


class Word(NamedTuple):
    """The best path through a word: its ids as bytes, score, what the second path loses (infinite: there is none), and its text decoded from the ids."""

    ids: bytes
    score: float
    gap: float
    decoded: str


class _Words(Cache):
    """Word -> its best path, worked out when first asked for."""

    def __init__(self, lattice: Lattice):
        super().__init__(500_000)
        self.lattice = lattice

    def __missing__(self, word: str) -> Word:
        self.room()
        got = self.older.get(word) or self.lattice.by_parts(word)
        if len(word) < 64:
            self[word] = got
        return got


def merge_ranks(scores: Sequence[float]) -> bool:
    """Whether scores are the places of a byte-pair model's merges, 0, -1, -2, ..., or its placeholder, rather than log-probabilities."""
    real = [s for s in scores if s > -1e8]
    return len(real) > 1 and all(s == int(s) for s in real) and all(b < a for a, b in zip(real, real[1:], strict=False))


def zipf(n: int) -> list[float]:
    """Log-probabilities of ``n`` pieces in order of frequency, by Zipf's law: the r-th has a share in proportion to 1 / (r + 2)."""
    total = sum(1 / (r + 2) for r in range(n))
    return [-math.log((r + 2) * total) for r in range(n)]


class Lattice:
    """Pieces and scores of a model; letters without a piece become byte pieces, or the unknown piece where there are none."""

    def __init__(self, pieces: list[tuple[str, float, int]], byte_ids: dict[int, int] | None = None, unknown_id: int = 0):
        self.number = {text: (i, score) for text, score, i in pieces}
        self.text = {i: text for text, _, i in pieces}
        #: Pieces, and the beginnings of pieces with ().
        self.begins = {t[:j]: () for t in self.number for j in range(1, len(t))} | self.number
        self.byte_ids = byte_ids or {}
        self.byte_of = {i: b for b, i in self.byte_ids.items()}
        self.unknown_id = unknown_id
        self.longest = max((len(t) for t, _, _ in pieces), default=1)
        self.low = min((s for _, s, _ in pieces if s > -1e8), default=0.0) - _UNKNOWN
        whole = any(SPACE in t.lstrip(SPACE) for t, _, _ in pieces)
        self.whole = whole
        self.split = (lambda t: [t] if t else []) if whole else re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+").findall
        #: Pairs of letters that stand side by side in some piece. No piece reaches over any other pair.
        self.inside = frozenset(t[j : j + 2] for t in self.number for j in range(len(t) - 1))
        self.words, self.kept = _Words(self), Cache(300_000)
        self.word = self.words.__getitem__
        self.paths: dict[tuple[str, int], list] = {}

    @classmethod
    def load(cls, path: str) -> Lattice:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        usual = [(sp.id_to_piece(i), sp.get_score(i), i) for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        if merge_ranks([s for _, s, _ in usual]):
            usual = [(text, score, i) for (text, _, i), score in zip(usual, zipf(len(usual)), strict=True)]
        return cls(usual, {int(sp.id_to_piece(i)[3:5], 16): i for i in range(n) if sp.is_byte(i)}, sp.unk_id())

    @staticmethod
    def normalize(text: str) -> str:
        """Blanks shown as marks, one put before the text; an empty text stays empty."""
        return SPACE + text.replace(" ", SPACE) if text else ""

    def edges(self, word: str) -> list[list[tuple[int, float, int]]]:
        """For each place the pieces that end there: (start, score, id); id -1 stands for a letter without a piece."""
        n, number, longest = len(word), self.number.get, self.longest
        ends: list[list[tuple[int, float, int]]] = [[] for _ in range(n + 1)]
        for start in range(n):
            single = False
            for end in range(start + 1, min(n, start + longest) + 1):
                hit = number(word[start:end])
                if hit:
                    ends[end].append((start, hit[1], hit[0]))
                    single = single or end == start + 1
            if not single:
                ends[start + 1].append((start, self.low, -1))
        return ends

    @staticmethod
    def forward(ends: list) -> tuple[list[float], list[tuple[int, float, int]]]:
        """Best score of each prefix and the edge that it comes by; the longer piece, then the smaller id wins ties."""
        best, by = [0.0], [(0, 0.0, 0)]
        for into in ends[1:]:
            top = max(into, key=lambda e: (best[e[0]] + e[1], -e[0], -e[2]))
            best.append(best[top[0]] + top[1])
            by.append(top)
        return best, by

    def ids_of(self, word: str, path: list[tuple[int, int, int]]) -> list[int]:
        """Ids of a path of (start, end, id); letters without a piece as bytes."""
        out: list[int] = []
        for start, end, i in path:
            if i >= 0:
                out.append(i)
            elif self.byte_ids:
                out += [self.byte_ids[b] for b in word[start:end].encode()]
            else:
                out.append(self.unknown_id)
        return out

    def decode(self, ids: list[int]) -> str:
        """The normalized text of ids: pieces in a row, byte pieces gathered into letters."""
        out, raw = [], bytearray()
        if self.byte_of.keys().isdisjoint(ids):
            return "".join([self.text.get(i, "⁇") for i in ids])
        for i in [*ids, None]:
            if i in self.byte_of:
                raw.append(self.byte_of[i])
                continue
            if raw:
                out.append(raw.decode("utf-8", "replace"))
                raw.clear()
            if i is not None:
                out.append(self.text.get(i, "⁇"))
        return "".join(out)

    def by_parts(self, word: str) -> Word:
        """``best_word``, put together where the lattice falls apart: its best path is that of its parts in a row, its least loss the least of theirs."""
        joined = [*map(self.inside.__contains__, map(add, word, word[1:]))]
        if all(joined):
            return self.best_word(word)
        found, at, kept = [], 0, self.kept
        for end in [i + 1 for i, j in enumerate(joined) if not j] + [len(word)]:
            part = word[at:end]
            got = kept.get(part)
            if got is None:
                kept.room()
                got = kept.older.get(part) or self.best_word(part)
                if len(part) < 64:
                    kept[part] = got
            found.append(got)
            at = end
        ids, scores, gaps, decoded = zip(*found, strict=True)
        text = "".join(decoded)
        return Word(b"".join(ids), sum(scores), min(gaps), word if text == word else text)

    def best_word(self, word: str) -> Word:
        """One forward pass keeps the best and the second-best score of each prefix; the longer piece wins ties."""
        n, table, longest, never, unknown = len(word), self.begins.get, self.longest, float("-inf"), (-1, self.low)
        best, second, by = [never] * (n + 1), [never] * (n + 1), [(0, 0)] * (n + 1)
        best[0] = 0.0
        for start in range(n):
            here, other = best[start], second[start]
            for end in range(start + 1, min(n, start + longest) + 1):
                hit = table(word[start:end])
                if hit is None:  # no piece begins like this
                    if end > start + 1:
                        break
                    hit = unknown
                if hit:
                    score, rest = here + hit[1], other + hit[1]
                    if score > best[end]:
                        second[end], best[end], by[end] = best[end], score, (start, hit[0])
                    elif score > second[end]:
                        second[end] = score
                    if rest > second[end]:
                        second[end] = rest
                elif end == start + 1:  # pieces begin with the letter, but it isn't one
                    score, rest = here + unknown[1], other + unknown[1]
                    if score > best[end]:
                        second[end], best[end], by[end] = best[end], score, (start, -1)
                    elif score > second[end]:
                        second[end] = score
                    if rest > second[end]:
                        second[end] = rest
        ids, at = [], n
        while at:
            start, i = by[at]
            if i >= 0:
                ids.append(i)
            else:  # letters without a piece: bytes, last one first
                ids += self.ids_of(word, [(start, at, -1)])[::-1]
            at = start
        ids.reverse()
        decoded = self.decode(ids)
        return Word(array("I", ids).tobytes(), best[n], best[n] - second[n], word if decoded == word else decoded)

    def nbest_word(self, word: str, n: int) -> list[tuple[float, list[int]]]:
        """The n best paths through a word: score and ids, best first; equal scores in order of pieces from the end."""
        kept = self.paths.get((word, n))
        if kept is None:
            ends = self.edges(word)
            best, _ = self.forward(ends)
            kept, ticket = [], 0
            queue: list[tuple] = [(-best[len(word)], 0, len(word), 0.0, None)]
            while queue and len(kept) < n:
                _, _, at, score, tail = heapq.heappop(queue)
                if at == 0:
                    path = []
                    while tail:
                        path.append(tail[:3])
                        tail = tail[3]
                    kept.append((score, self.ids_of(word, path)))
                    continue
                for start, own, i in sorted(ends[at], key=lambda e: (e[0], e[2])):
                    ticket += 1
                    heapq.heappush(queue, (-(score + own + best[start]), ticket, start, score + own, (start, at, i, tail)))
            if len(self.paths) > 100_000:
                self.paths.clear()
            if len(word) < 64:
                self.paths[word, n] = kept
        return kept

    def nbest(self, text: str, n: int) -> list[tuple[float, list[int]]]:
        """The n best segmentations of a whole text: score and ids."""
        parts = self.split(self.normalize(text))
        known = [self.word(w) for w in parts]
        out = []
        for score, swaps in self.ranked(parts, known, n):
            ids: list[int] = []
            for i, w in enumerate(known):
                ids += swaps[i] if i in swaps else np.frombuffer(w.ids, "<u4").tolist()
            out.append((score, ids))
        return out

    def ranked(self, parts: list[str], known: list[Word], n: int) -> list[tuple[float, dict[int, list[int]]]]:
        """Scores of the n best segmentations and, for each, the words that leave their best path, with their ids."""
        return self.ranked_by(parts.__getitem__, [w.score for w in known], [w.gap for w in known], n)

    def ranked_by(self, part: Callable[[int], str], scores: Sequence[float], gaps: Sequence[float], n: int) -> list[tuple[float, dict[int, list[int]]]]:
        total, lost, k = float(np.sum(scores)), np.asarray(gaps, float), min(n - 1, len(gaps))
        open_ = [] if k < 1 else [i for i in sorted(np.argpartition(lost, k - 1)[:k].tolist(), key=lambda i: (gaps[i], i)) if gaps[i] < float("inf")]
        rows: list[tuple[float, dict[int, list[int]]]] = [(0.0, {})]
        for i in open_:
            own = self.nbest_word(part(i), n)
            more = [(loss + own[0][0] - score, {**swaps, i: ids} if rank else swaps) for loss, swaps in rows for rank, (score, ids) in enumerate(own)]
            rows = sorted(more, key=lambda r: r[0])[:n]
        return [(total - loss, swaps) for loss, swaps in rows]


@lru_cache(maxsize=2)
def lattice(path: str) -> Lattice:
    return Lattice.load(path)


def summaries(known: Lattice, texts: pa.Array, n: int) -> list[tuple]:
    """Of each text (no nulls): pieces, checksum, score, the n best scores, and whether decoding gives it again.

    Texts whose words are set apart by single blanks are split together, and their distinct words looked up once.
    """
    odd = pc.or_(pc.match_substring_regex(texts, f"^$|^ | $|  |{SPACE}"), pa.scalar(known.whole))
    parts = pc.split_pattern(texts.filter(pc.invert(odd)), " ")
    coded = parts.flatten().dictionary_encode()
    words = [SPACE + w for w in coded.dictionary.to_pylist()]
    found = list(map(known.word, words))
    codes, bounds = coded.indices.to_numpy(), np.asarray(parts.offsets).astype(np.int64)
    sizes = np.array([len(w.ids) for w in found], np.int64) // 4
    scores, gaps = np.array([w.score for w in found], float), np.array([w.gap for w in found], float)
    same = np.array([w.decoded == s for w, s in zip(found, words, strict=True)], bool)
    flat, starts = np.frombuffer(b"".join([w.ids for w in found]), "<u4"), np.cumsum(sizes) - sizes
    easy = []
    for a, b in zip(bounds.tolist(), bounds[1:].tolist(), strict=False):
        own = codes[a - bounds[0] : b - bounds[0]]
        n_own = sizes[own]
        ends = np.cumsum(n_own)
        ids = flat[np.repeat(starts[own] - (ends - n_own), n_own) + np.arange(ends[-1])]
        rows = known.ranked_by(lambda i, own=own: words[own[i]], scores[own], gaps[own], n)
        easy.append((len(ids), zlib.crc32(ids), rows[0][0], [s for s, _ in rows], bool(same[own].all())))
    easy_, out = iter(easy), []
    for hard, text in zip(odd.to_pylist(), texts, strict=True):
        if not hard:
            out.append(next(easy_))
            continue
        shown = known.normalize(text.as_py())
        own_words = known.split(shown)
        best = [known.word(w) for w in own_words]
        ids_ = b"".join([w.ids for w in best])
        rows = known.ranked_by(own_words.__getitem__, [w.score for w in best], [w.gap for w in best], n)
        out.append((len(ids_) // 4, zlib.crc32(ids_), rows[0][0], [s for s, _ in rows], "".join([w.decoded for w in best]) == shown))
    return out


def nbest_table(docs: DataFrame, model_path: str, n: int = 4) -> DataFrame:
    """doc_id, n_pieces, ids_crc32, score of the best segmentation, scores of the n best, and round_trip.

    ``ids_crc32`` is over the best path's ids as little-endian unsigned 32-bit integers; ``round_trip`` tells whether
    decoding them gives the text again. Scores are log-probabilities, highest first, fewer than ``n`` where there are no
    more segmentations. Null and empty texts have no pieces, score 0 and one segmentation; texts of any length are taken
    whole; rows stay as they are, with null or repeated ids too; an empty table gives an empty one; other columns play
    no part.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = lattice(model_path)
        for batch in (part for whole in batches for part in by_size(whole)):
            out = summaries(known, batch.column(1), n)
            kinds = (pa.int64(), pa.int64(), pa.float64(), pa.list_(pa.float64()), pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([r[i] for r in out], kind) for i, kind in enumerate(kinds))], names=["doc_id", "n_pieces", "ids_crc32", "score", "scores", "round_trip"])

    return text_of(docs).mapInArrow(run, "doc_id long, n_pieces long, ids_crc32 long, score double, scores array<double>, round_trip boolean")


def decode_table(ids: DataFrame, model_path: str) -> DataFrame:
    """doc_id and text of rows (doc_id, ids array<int>): pieces in a row, marks as blanks, the first one left out. Null ids: an empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = lattice(model_path)
        for batch in batches:
            texts = [known.decode(x or []).replace(SPACE, " ")[1:] for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return ids.select(F.col("doc_id").cast("long"), "ids").mapInArrow(run, "doc_id long, text string")


def encode_table(docs: DataFrame, model_path: str) -> DataFrame:
    """doc_id and ids of the best segmentation of every whole text; null and empty texts have none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = lattice(model_path)
        for batch in batches:
            rows = [np.frombuffer(b"".join([known.word(w).ids for w in known.split(known.normalize(t))]), "<u4").tolist() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return text_of(docs).mapInArrow(run, "doc_id long, ids array<int>")
