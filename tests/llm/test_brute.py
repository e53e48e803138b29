"""Operators as queries against brute-force versions that share no code with them."""

import binascii
import hashlib
import math
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from hazejoin import _tokenizer_assets
from hazejoin.llm import fingerprint, linededup, packing, pieces, quality, sharding, simhash, tokencount, topk

SF = "/root/testdata/sf0.001"
BYTES, MODEL = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("piece_bpe_32k.model")
#: Null, empty and blank texts, ties, repeated rows and ids, no id, a long text; names that the operators give or use.
ODD = [(1, None, "x"), (2, "", "y"), (3, " \n\t ", "z"), (4, "one two three four five six", "z"), (5, "one two three four five six", "z"), (6, "other words", None), (6, "of one id", None), (6, "of one id", None), (None, "no id here at all", "x"), (None, None, "x"), (None, "no id here at all", "y"), (-9, "word é😀 " * 4000, "x")]
CLASH = "doc_id long, text string, row string"


@pytest.fixture(scope="module")
def odd(spark):
    extra = {c: F.lit("clash") for c in ("fingerprint", "component_id", "score", "shard", "piece", "sequence_id", "start", "pid", "x", "sig", "line", "line_id", "_own", "_gone", "n_tokens", "has_id", "copies", "first", "held_out")}
    return spark.createDataFrame(ODD, CLASH).withColumns(extra)


def digest64(parts):
    seed = 42
    for p in parts:
        seed = xxh64_intdigest(p, seed)
    return seed


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def long_bytes(x):
    return (x & (2**64 - 1)).to_bytes(8, "little")


def order_minhash(text):
    """64 components of two 3-mers of word pieces, straight from the definition."""
    parts = [p.encode() for p in re.findall(r"\S{1,4}", text, re.ASCII)]
    n = max(len(parts) - 2, min(len(parts), 1))
    grams = [digest64(parts[i : i + 3]) >> 27 for i in range(n)]  # 37 bits
    grams = [g - (1 << 37) if g >> 36 else g for g in grams]
    met, points = {}, []
    for i, g in enumerate(grams):
        nth = met.get(g, 0)
        met[g] = nth + 1
        points.append((digest64([long_bytes(g), nth.to_bytes(4, "little")]) >> 28, i))
    points.sort()
    out = []
    for j in range(64):
        if not points:
            out.append(0)
            continue
        mark = j * ((1 << 36) // 64)
        at = sum(p < mark for p, _ in points)
        spots = sorted({points[(at + e) % len(points)][1] for e in range(2)})
        out.append(digest64([long_bytes(grams[s]) for s in spots]) & 0xFFFFFFFF)
    return out


def test_fingerprints(spark, odd):
    tables = [odd, spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").limit(60)]
    for docs in tables:
        rows = [(r["doc_id"], r["text"] or "") for r in docs.collect()]
        chars = sorted({(i is not None, i or 0, signed(digest64([t.encode()])), t) for i, t in rows}, reverse=True)
        after = {k: chars[(at + 1) % len(chars)][3] for at, k in enumerate(chars)}
        want = []
        for i, t in rows:
            follow = after[i is not None, i or 0, signed(digest64([t.encode()])), t]
            half = len(t) // 2
            edited = t[: len(t) - half] + follow[:half]
            a, b, c = order_minhash(t), order_minhash(edited), order_minhash(follow)
            word = lambda x: "".join(f"{v:08x}" for v in x)
            same = lambda x, y: sum(p == q for p, q in zip(x, y, strict=True)) / 64
            want.append((str(i), len(t), hashlib.sha256(edited.encode()).hexdigest(), word(a), word(b), same(a, b), same(a, c)))
        assert sorted((str(r[0]), *r[1:]) for r in fingerprint.fingerprints(docs).collect()) == sorted(want)


def test_quality_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = quality.classify(docs, labels)
    assert got.count() == docs.count()
    rows = got.join(labels.where("quality in (0, 1)"), "doc_id").collect()
    for r in rows:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and r["predicted"] == int(r["score"] >= 0.3)
    good, bad = ([r["score"] for r in rows if r["held_out"] and r["quality"] == q] for q in (1, 0))
    auc = np.mean([[g > b or 0.5 * (g == b) for b in bad] for g in good])
    assert auc > 0.97


def test_quality_is_the_discriminant(spark, odd):
    """Scores against densities with full inverses and determinants, from moments taken directly."""
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    x = {r["doc_id"]: quality.statistics(r["text"] or "") for r in docs.collect()}
    y = {r["doc_id"]: r["quality"] for r in labels.collect() if r["quality"] in (0, 1)}
    learn = [i for i in x if i in y and zlib.crc32(str(i).encode()) % 5]
    sets = [np.array([x[i] for i in learn if y[i] == c]) for c in (0, 1)]
    every = np.concatenate(sets)
    center, scale = every.mean(axis=0), np.sqrt(np.maximum(every.var(axis=0), 1e-6))
    z = [(s - center) / scale for s in sets]
    covs = [np.cov(s.T, bias=True) for s in z]
    pooled = sum(len(s) * c for s, c in zip(z, covs, strict=True)) / len(every)
    density = []
    for s, cov in zip(z, covs, strict=True):
        mixed = 0.8 * cov + 0.2 * pooled
        mixed = 0.85 * mixed + 0.15 * max(np.trace(mixed) / len(center), 1e-3) * np.eye(len(center))
        mean, inverse, logdet = s.mean(axis=0), np.linalg.inv(mixed), np.linalg.slogdet(mixed)[1]
        density.append(lambda v, mean=mean, inverse=inverse, logdet=logdet: -0.5 * ((v - mean) @ inverse @ (v - mean) + logdet))
    ratio = {i: density[1]((v - center) / scale) - density[0]((v - center) / scale) for i, v in x.items()}
    model = quality.fit(quality.statistics_table(docs), labels)
    for i, v in x.items():
        assert abs(model.ratio(v[None])[0] - ratio[i]) < 1e-6 * max(1, abs(ratio[i]))
    got = quality.classify(odd, labels).collect()
    assert len(got) == len(ODD) and all(0 <= r["score"] <= 1 and (r["doc_id"] is not None or r["held_out"]) for r in got)
    kept = quality.accepted(odd, labels)
    assert kept.columns == odd.columns and kept.count() == sum(r["predicted"] for r in got)


def test_sum_of_squares_choice():
    """Each item goes where the squared counts of open bins by gap become smallest; the smaller gap wins ties, a new bin loses them."""
    rng = np.random.default_rng(5)
    for size in (3, 7, 12):
        lengths = rng.integers(1, size + 1, 200)
        bins, offsets = packing.sum_of_squares(lengths, size)
        gaps = {}
        for s, b, o in zip(lengths.tolist(), bins.tolist(), offsets.tolist(), strict=True):
            def after(gap, s=s):
                counts = {}
                for g in gaps.values():
                    if 0 < g < size:
                        counts[g] = counts.get(g, 0) + 1
                if gap < size:
                    counts[gap] -= 1
                if 0 < gap - s < size:
                    counts[gap - s] = counts.get(gap - s, 0) + 1
                return sum(v * v for v in counts.values())

            options = sorted((after(g), g) for g in {g for g in gaps.values() if s <= g < size} | {size})
            gap = gaps.get(b, size)
            assert (after(gap), gap) == options[0] and o == size - gap
            gaps[b] = gap - s


def test_packing_pieces(spark, odd):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(BYTES)
    for docs in (odd, spark.read.parquet(f"{SF}/documents.parquet")):
        want = []
        for r in docs.collect():
            ids = np.array([*tok.encode(r["text"] or "", add_special_tokens=False).ids, 0], "<u4")
            first = (len(ids) - 1) % 2048 + 1
            ends = [0, *range(first, len(ids) + 1, 2048)]
            want += [(str(r["doc_id"]), k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(ends, ends[1:], strict=False))]
        got = packing.pack_documents(docs, BYTES).collect()
        assert sorted((str(r["doc_id"]), r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == sorted(want)
        fill = {}
        for r in sorted(got, key=lambda r: (r["sequence_id"], r["offset"])):
            assert fill.get(r["sequence_id"], 0) == r["offset"]
            fill[r["sequence_id"]] = r["offset"] + r["length"]
        assert max(fill.values()) <= 2048


def test_shards(spark, odd):
    def place(key, n):
        scores = []
        for j in range(n):
            u = (int(hashlib.md5(f"{key}:{j}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
            scores.append((-1 / math.log(u), j))
        return max(scores)[1]

    for docs in (odd, spark.read.parquet(f"{SF}/documents.parquet")):
        rows, got = docs.collect(), sharding.shard(docs).collect()
        raw = [((r["text"] or "").encode(), "null" if r["doc_id"] is None else str(r["doc_id"])) for r in rows]
        want = sorted((key, len(t) + 1, binascii.crc32(t), "key", place(key, 16), place(key, 17)) for t, key in raw)
        assert sorted(("null" if r["doc_id"] is None else str(r["doc_id"]), r["size"], r["text_crc32"], r["law"], r["shard"], r["grown_shard"]) for r in got) == want
        for s in range(16):
            own = sorted((r["slot"], r["doc_id"] is not None, r["doc_id"] or 0) for r in got if r["shard"] == s)
            assert [x[0] for x in own] == list(range(len(own))) and [x[1:] for x in own] == sorted(x[1:] for x in own)


def test_nbest_of_the_model(spark, odd):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    known = pieces.lattice(MODEL)
    assert all(-25 < s < 0 for _, s in known.number.values()) and abs(sum(math.exp(s) for _, s in known.number.values()) - 1) < 1e-9

    def paths(word):
        if not word:
            return [0.0]
        out = []
        for end in range(1, len(word) + 1):
            hit = known.number.get(word[:end])
            if hit is None and end == 1:
                hit = (-1, known.low)
            if hit is not None:
                out += [hit[1] + rest for rest in paths(word[end:])]
        return out

    for word in ("▁the", "▁words", "▁été", "▁a日", "▁▁x", "▁streams"):
        got = known.nbest_word(word, 6)
        assert [round(s, 9) for s, _ in got] == [round(s, 9) for s in sorted(paths(word), reverse=True)[:6]]
        assert abs(known.best_word(word).score - got[0][0]) < 1e-9
    plain = ["The quick brown fox jumps over the lazy dog", "Data pipelines at scale need careful design"]
    assert [len(known.nbest(t, 1)[0][1]) for t in plain] == [len(sp.encode(t)) for t in plain]
    for docs in (odd, spark.read.parquet(f"{SF}/documents.parquet")):
        rows = sorted((str(r["doc_id"]), r["text"] or "") for r in docs.collect())
        want = []
        for i, t in rows:
            best = known.nbest(t, 4)
            ids = np.array(best[0][1], "<u4")
            want.append((i, len(ids), zlib.crc32(ids.tobytes()), [round(s, 6) for s, _ in best]))
        got = pieces.nbest_table(docs, MODEL).collect()
        assert all(r["round_trip"] for r in got)
        assert sorted((str(r["doc_id"]), r["n_pieces"], r["ids_crc32"], [round(s, 6) for s in r["scores"]]) for r in got) == sorted(want)
        again = pieces.decode_table(pieces.encode_table(docs, MODEL), MODEL).collect()
        assert sorted((str(r["doc_id"]), r["text"]) for r in again) == rows


def test_near_duplicates_of_odd_rows(odd):
    got = simhash.near_duplicates(odd).collect()
    roots = {}
    for r in got:
        roots.setdefault(r["fp"], set()).add(r["component_id"])
    assert len(got) == len(ODD) and all(len(v) == 1 for v in roots.values())
    assert {r["component_id"] for r in got if r["doc_id"] in (1, 2, 3)} == {1} and {r["component_id"] for r in got if r["doc_id"] in (4, 5)} == {4}
    kept = simhash.first_copies(odd)
    assert kept.columns == odd.columns
    assert sorted((str(r["doc_id"]), r["text"]) for r in kept.collect()) == sorted([("1", "None") if t is None else (str(i), t) for i, t in {(-9, ODD[-1][1]), (4, ODD[3][1]), (6, "other words"), (6, "of one id"), (None, "no id here at all")}] + [("1", None)], key=lambda x: (x[0], str(x[1])))


def test_vectors_without_id_or_alike(spark):
    rows = [(0, [1.0, 0.5]), (None, [9.0, 9.0]), (7, [1.0, 1.0]), (7, [1.0, 1.0]), (100, []), (100, [1.0, 0.25]), (8, None)]
    docs = spark.createDataFrame([(*r, "clash", 1) for r in rows], "vec_id long, embedding array<float>, v string, rank int")
    got = [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in topk.top_k(docs).orderBy("query_id", "rank").collect()]
    unit = 1024**2
    assert [x for x in got if x[0] == 0] == [(0, 1, 7, unit * 3 // 2), (0, 2, 7, unit * 3 // 2), (0, 3, 100, unit * 9 // 8)]


def test_empty_tables(spark, odd):
    none = odd.limit(0)
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for df in (quality.classify(none, labels), quality.accepted(none, labels), pieces.nbest_table(none, MODEL), pieces.encode_table(none, MODEL), simhash.first_copies(none), linededup.drop_repeated_lines(none), tokencount.prefix_token_counts(none, BYTES)):
        assert df.count() == 0


def test_counts_of_odd_rows(odd):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(BYTES)
    got = sorted((str(r["doc_id"]), r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in tokencount.token_counts(odd, BYTES).collect())
    counts = [(str(i), len((t or "").encode()), len(tok.encode(t or "", add_special_tokens=False).ids)) for i, t, _ in ODD]
    assert got == sorted((i, b, n, n > 512) for i, b, n in counts)
