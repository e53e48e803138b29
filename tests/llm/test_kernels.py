"""The operators' kernels against brute force."""

import cProfile
import random
import re
import zlib
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
from hazejoin import _tokenizer_assets
import pytest

from hazejoin.llm import fingerprint, idstore, linededup, packing, pieces, quality, sharding, simhash, tokencount, topk, words

BYTES, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
BITS = ["a", "b", " ", "  ", "\n", "\t", "'s", "'re", "don't", "12", "²", "é", "日本", "<|endoftext|>", "!!", "...", "_", " ", "The", " and", "😀", "İ"]


def texts(n, seed=1, most=9):
    rng = random.Random(seed)
    return ["".join(rng.choice(BITS) for _ in range(rng.randint(0, most))) for _ in range(n)]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_ids_are_the_librarys(name):
    known = words.WordIds(_tokenizer_assets.path(name))
    some = texts(1500) + ["".join(map(chr, range(0x20, 0x250))), " a", "a ", "a  b", "a \nb", "a\n b", "a\n\nb", "\n", " ", "1a2b!3", "a1b2", "!a?b 12 !!", "a ! b", "\t\tA", "a \t"]
    made = known.many(pa.array(some))
    for t, m in zip(some, made, strict=True):
        assert known.ids(t) == known.whole(t) == m.tobytes(), t
    assert known.many(pa.array([], pa.string())) == []


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_ids_of_easy_texts(name):
    known, rng = words.WordIds(_tokenizer_assets.path(name)), random.Random(9)
    some = ["".join(rng.choice("aBé1!,.| \n\t  xy#") for _ in range(rng.randint(0, 14))) for _ in range(4000)]
    for t, m in zip(some, known.many(pa.array(some)), strict=True):
        assert known.whole(t) == m.tobytes(), t


def test_prefix_counts_are_the_librarys():
    known = tokencount.PrefixCounts(BYTES)
    for t in texts(250, 2):
        want = [len(known.words.library.encode(t[:i]).ids) for i in range(len(t) + 1)]
        assert known.table(t).tolist() == want
        budget = max(want) // 2
        assert tokencount.longest_prefix(known.table(t), budget) == max(i for i, n in enumerate(want) if n <= budget)


def test_packing_fits():
    rng = np.random.default_rng(0)
    lengths = np.sort(rng.integers(1, 101, 3000))[::-1]
    bins, offsets = packing.sum_of_squares(lengths, 100)
    fill: dict[int, int] = {}
    for b, o, s in zip(bins.tolist(), offsets.tolist(), lengths.tolist(), strict=True):
        assert fill.get(b, 0) == o
        fill[b] = o + s
    assert max(fill.values()) <= 100 and len(fill) <= 1.05 * -(-int(lengths.sum()) // 100)


def test_crc_of_parts_and_cuts():
    a, b = b"one" * 7, b"two" * 300
    assert idstore.crc_of_both(zlib.crc32(a), zlib.crc32(b), len(b)) == zlib.crc32(a + b)
    ids = np.random.default_rng(1).integers(0, 50000, 9000).astype("<u4")
    ends = idstore.cuts(ids)
    assert ends[-1] == len(ids) and all(0 < y - x <= 1024 for x, y in zip([0, *ends], ends, strict=False))
    moved = idstore.cuts(np.concatenate([ids[:50], ids]))  # cuts settle again after what was put in
    assert len({x - 50 for x in moved} & set(ends)) > len(ends) // 2


def lev(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_line_kernels():
    rng = random.Random(3)
    for _ in range(3000):
        a = "".join(rng.choice("abc") for _ in range(rng.randint(0, 14)))
        b = list(a)
        for _ in range(rng.randint(0, 4)):
            i = rng.randint(0, len(b))
            b[i : i + rng.randint(0, 1)] = rng.choice(["", "a", "x"])
        b = "".join(b)
        d = lev(a, b)
        sig = linededup.signatures([a, b])
        assert (int(sig[0]) ^ int(sig[1])).bit_count() <= 4 * d
        for t in (0, 1, 2, 3):
            assert linededup.within(a, b, t) == (d <= t)
            short, long = sorted((a, b), key=len)
            if d <= t and len(short) > t:
                segs = linededup.segments(len(short), t)
                assert any(long[p : p + z] == short[segs[i][0] : segs[i][0] + z] for i, p, z in linededup.windows(len(long), len(short), t))


def test_simhash_and_groups():
    assert simhash.simhash("") == 0 and simhash.simhash(" \n ") == 0
    assert simhash.simhash("A b C d e") == simhash.simhash("a  B\nc D e")
    both = np.eye(64) * 50 + 50 * 0.5
    for n in (1000, 10**7):
        plan = simhash.allocate(n, both, 4)
        assert sum(t + 1 for _, t in plan) == 5
        assert len({b for g, _ in plan for b in g}) == sum(len(g) for g, _ in plan)


def test_parity_never_shows_more_than_differs():
    rng = np.random.default_rng(3)
    for _ in range(300):
        a = np.unique(rng.integers(0, 2**63, rng.integers(0, 400), dtype=np.uint64))
        b = np.unique(np.concatenate([a[rng.random(len(a)) < rng.choice([0.3, 0.9, 1])], rng.integers(0, 2**63, rng.integers(0, 60), dtype=np.uint64)]))
        x, y = sorted((simhash.parity(a), simhash.parity(b)), key=len)
        while len(y) > len(x):
            y = y[: len(y) // 2] ^ y[len(y) // 2 :]
        shown = int(np.bitwise_count(x ^ y).sum())
        assert shown <= len(np.setxor1d(a, b)) and (len(a) != len(b) or shown >= 0.6 * len(np.setxor1d(a, b)) or len(x) == 1)


def test_nbest_against_all_paths():
    names = ["a", "b", "ab", "ba", "aba", "▁", "▁a", "▁ab", "c", "bc"]
    known = pieces.Lattice([(p, -float(i * 7 % 11) - 0.5, i + 10) for i, p in enumerate(names)], {b: 100 + b for b in range(256)})

    def all_paths(w):
        out = []

        def go(at, score):
            if at == len(w):
                out.append(score)
                return
            for e in range(at + 1, len(w) + 1):
                if w[at:e] in known.number:
                    go(e, score + known.number[w[at:e]][1])
            if w[at] not in known.number:
                go(at + 1, score + known.low)

        go(0, 0.0)
        return sorted(out, reverse=True)

    rng = random.Random(2)
    for _ in range(400):
        t = "".join(rng.choice("aabbc é") for _ in range(rng.randint(0, 8)))
        got = known.nbest(t, 4)
        assert [round(s, 9) for s, _ in got] == [round(s, 9) for s in all_paths(known.normalize(t))[:4]]
        assert all(known.decode(ids) == known.normalize(t) for _, ids in got)


def test_topk_kernel():
    rng = np.random.default_rng(4)
    x = rng.integers(-300, 300, (500, 16))
    x[100:140] = x[7]
    ids = np.arange(500) * 3
    q, v, s = topk.best(x[:9], ids[:9], x, ids, 10, block=64)
    for i in range(9):
        want = sorted(((-int(x[i] @ x[j]), int(ids[j])) for j in range(500) if j != i))[:10]
        assert [(-int(a), int(b)) for a, b in zip(s[q == ids[i]], v[q == ids[i]], strict=True)] == want


def test_quality_model_separates():
    rng = np.random.default_rng(0)
    x0, x1 = rng.normal(0, 1, (400, 6)), rng.normal(1.5, 0.5, (900, 6))
    model = quality.fit_moments(np.array([400.0, 900.0]), np.array([x0.sum(0), x1.sum(0)]), np.array([x0.T @ x0, x1.T @ x1]))
    assert (model.score(x1) > 0.5).mean() > 0.95 and (model.score(x0) < 0.5).mean() > 0.9
    empty = quality.fit_moments(np.zeros(2), np.zeros((2, 6)), np.zeros((2, 6, 6)))
    assert np.isfinite(empty.score(x0)).all()
    assert len(quality.statistics("")) == quality.DIMS and np.isfinite(quality.statistics("\n|x")).all()


assert fingerprint.COMPONENTS and sharding.rendezvous


def test_word_borders_next_to_every_easy_character():
    known = words.WordIds(WORDS)
    shown = [chr(c) for c in range(0x250) if re.fullmatch(words._EASY, chr(c))]
    near = [f"{a}{c}{b}" for c in shown for a in ("x", "7", "-", " ", "é", "×", "") for b in ("x", "7", "-", "\n", "é", "÷", "")]
    near += ["", " ", "\n\t", "x" * 70, *near[:9], "µª º»«Ⱥx ȽɁɄ12"]
    got = known.many(pa.array(near).slice(3))
    assert [x.tolist() for x in got] == [known.library.encode(t, add_special_tokens=False).ids for t in near[3:]]


def test_store_encodes_documents_together(monkeypatch):
    """Of numpy's and Arrow's calls few are made for each document, so that short ones don't cost more than their ids (F1)."""
    monkeypatch.setattr(idstore, "TaskContext", SimpleNamespace(get=lambda: SimpleNamespace(partitionId=lambda: 0)))
    batch = pa.record_batch([pa.array(range(400)), pa.array([" ".join(f"word{j % 50} and" for j in range(i, i + 80)) for i in range(400)])], names=["doc_id", "text"])
    run = idstore._encoded(WORDS, 1)
    list(run(iter([batch])))
    seen = cProfile.Profile()
    seen.enable()
    (made,) = run(iter([batch]))
    seen.disable()
    array_calls = sum(x.callcount for x in seen.getstats() if re.search("numpy|pyarrow", str(x.code)))
    assert made.num_rows > 400 and array_calls < 1000


def test_chunks_of_many_documents_are_those_of_each():
    rng = np.random.default_rng(3)
    each = [rng.integers(0, 50000, n).astype("<u4") for n in (1, 64, 65, 0x8000 - 7, 40, 1, 5000, 0x10001)] + [np.zeros(5000, "<u4")]
    stops = np.cumsum([len(x) for x in each]).tolist()
    found = idstore.marks(np.concatenate(each)).tolist()
    for own, at, to in zip(each, [0, *stops], stops, strict=False):
        assert [e - at for e in idstore.ends_between([m for m in found if at < m <= to], at, to)] == idstore.cuts(own)
