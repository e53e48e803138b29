"""The operators as queries: odd rows, and results against brute force on small tables."""

import hashlib

import pytest
from pyspark.sql import functions as F

from hazejoin.llm import fingerprint, idstore, linededup, packing, quality, sharding, simhash, tokencount, topk
from hazejoin.llm.common import components

from hazejoin import _tokenizer_assets

BYTES, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
LINE = "a line that is long enough to count as one for the clean-up"
ROWS = [(1, None, "x"), (2, "", "y"), (3, "one two three four five six", "z"), (4, "one two three four five six", "z"), (9, LINE + "\n" + LINE[:-1] + "\nend", "y"), (12, LINE + "\nother words of its own, and enough of them to keep the text\nmore to keep here, a second time", None), (15, "word " * 3000, "x"), (20, "é😀 " * 5, "x")]
SCHEMA = "doc_id long, text string, _own string"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def rows(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def test_fingerprints(docs):
    got = rows(fingerprint.fingerprints(docs))
    texts = {i: t or "" for i, t, _ in ROWS}
    order = sorted(texts, reverse=True)
    for at, i in enumerate(order):
        n, after = len(texts[i]), texts[order[(at + 1) % len(order)]]
        edited = texts[i][: n - n // 2] + after[: n // 2]
        assert got[i]["n_chars"] == n and got[i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= got[i]["near_edited"] <= 1 and 0 <= got[i]["near_next"] <= 1
    assert got[3]["fingerprint"] == got[4]["fingerprint"] != got[9]["fingerprint"] and got[4]["near_next"] == 1.0


def test_counts_and_packing(docs):
    counts = rows(tokencount.token_counts(docs, BYTES))
    assert counts[1]["n_tokens"] == counts[2]["n_tokens"] == 0 and counts[15]["over_limit"]
    packed = packing.pack_documents(docs, BYTES).collect()
    bins: dict = {}
    for r in packed:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    for i, c in counts.items():
        assert sum(r["length"] for r in packed if r["doc_id"] == i) == c["n_tokens"] + 1


def stream(text):
    import numpy as np
    from tokenizers import Tokenizer

    return np.array([*Tokenizer.from_file(WORDS).encode(text or "", add_special_tokens=False).ids, 1], "<u4")


def test_store_round_trip(spark, tmp_path):
    import zlib

    many = [*ROWS, (None, "no id", "x"), (None, None, "x"), (5, "first of two", None), (5, "second of the two rows", None), (15, "word " * 3000, "x"), (-4, " ".join(f"w{i}" for i in range(9000)), None)]
    docs = spark.createDataFrame(many, SCHEMA)
    idstore.write_store(docs, WORDS, 1, f"{tmp_path}/s")
    ids = sorted(((-(10**9) if r["doc_id"] is None else r["doc_id"], r["start"], tuple(r["ids"])) for r in idstore.read_ids(spark, f"{tmp_path}/s").collect()))
    assert sorted((a, c) for a, _, c in ids) == sorted((-(10**9) if i is None else i, tuple(stream(t).tolist())) for i, t, _ in many)
    at = 0
    for (_, start, own), (_, after, _) in zip(ids, [*ids[1:], (0, None, 0)], strict=True):
        assert start == at
        at += len(own)
        assert after in (at, None)
    got = sorted((r["start"], r["n_tokens"], r["ids_crc32"]) for r in idstore.read_store(spark, f"{tmp_path}/s").collect())
    import numpy as np

    assert got == sorted((b, len(c), zlib.crc32(np.array(c, "<u4").tobytes())) for _, b, c in ids)
    chunks = spark.read.parquet(f"{tmp_path}/s/chunks")
    assert chunks.count() == chunks.select("digest").distinct().count()
    assert rows(idstore.store_and_read(docs.where("doc_id = 9"), WORDS))[9]["start"] == 0


@pytest.mark.parametrize("part,lost", [("chunks", "length(payload) > 1000"), ("chunks", None), ("recipes", "doc_id = 2"), ("blocks", "true"), ("ranges", "pid = 0"), ("top", "true")])
def test_store_finds_damage(spark, tmp_path, part, lost):
    docs = spark.range(40).select(F.col("id").alias("doc_id"), F.concat(F.lit("text number "), F.col("id"), F.lit(" "), F.repeat(F.lit("so on "), 300)).alias("text"))
    idstore.write_store(docs, WORDS, 1, f"{tmp_path}/s")
    assert idstore.read_store(spark, f"{tmp_path}/s").count() == 40
    table = spark.read.parquet(f"{tmp_path}/s/{part}")
    kept = table.where(f"not ({lost})") if lost else table.withColumn("payload", F.concat(F.substring("payload", 3, 10**6), F.unhex(F.lit("0102"))))
    kept.write.parquet(f"{tmp_path}/other")
    import shutil

    shutil.rmtree(f"{tmp_path}/s/{part}")
    shutil.move(f"{tmp_path}/other", f"{tmp_path}/s/{part}")
    for read in (idstore.read_store, idstore.read_ids):
        with pytest.raises(Exception, match="DamagedStore|lost or damaged"):
            read(spark, f"{tmp_path}/s").collect()


def test_shards_grow_into_the_new_one_only(spark):
    many = spark.range(3000).select(F.col("id").alias("doc_id"), F.col("id").cast("string").alias("text"))
    got = sharding.shard(many).collect()
    assert all(r["grown_shard"] in (r["shard"], 16) for r in got)
    for s in range(16):
        slots = sorted(r["slot"] for r in got if r["shard"] == s)
        assert slots == list(range(len(slots))) and 120 < len(slots) < 260
    heavy = sharding.shard(many, 2, [3.0, 1.0]).where("shard = 0").count()
    assert 2100 < heavy < 2400


def test_lines(docs):
    got = {(r["doc_id"], r["line_no"]): r for r in linededup.repeated_lines(docs).collect()}
    assert not got[9, 0]["repeated"] and got[9, 1]["repeated"] and got[12, 0]["repeated"] and got[9, 0]["n_links"] == 1
    kept = rows(linededup.drop_repeated_lines(docs))
    assert kept[12]["text"] == ROWS[5][1].split("\n", 1)[1] and kept[1]["text"] is None and len(kept) == len(ROWS)


def test_near_duplicates(docs):
    got = rows(simhash.near_duplicates(docs))
    assert got[3]["component_id"] == got[4]["component_id"] == 3 and got[2]["component_id"] == got[1]["component_id"] == 1
    fps = {i: got[i]["fp"] & (2**64 - 1) for i in got}
    for i in fps:
        assert fps[i] == simhash.simhash(dict((a, b or "") for a, b, _ in ROWS)[i])
    links = {(min(a, b), max(a, b)) for a in fps.values() for b in fps.values() if a != b and (a ^ b).bit_count() <= 4}
    found = simhash.links(simhash.fingerprints(docs).select("fp").distinct()).collect()
    assert {tuple(sorted(x & (2**64 - 1) for x in r)) for r in found} == links


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 50), (60, 50), (7, 7), (200, 100)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(1, 41)) and got[200] == got[60] == got[100] == 50


def test_topk(spark):
    vectors = [(0, [1.0, 2.0]), (100, [0.5, -1.0]), (3, [3.0, 1.0]), (4, None), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [3.0, 1.0])]
    got = topk.top_k(spark.createDataFrame(vectors, "vec_id long, embedding array<float>")).where("query_id = 0").orderBy("rank").collect()
    assert [(r["vec_id"], r["score"]) for r in got] == [(3, 5 * 1024**2), (7, 5 * 1024**2), (100, int(-1.5 * 1024**2))]


def test_quality_without_labels(docs, spark):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got = quality.classify(docs, labels).collect()
    assert len(got) == len(ROWS) and all(0 <= r["score"] <= 1 for r in got)


def test_empty_tables(none, spark):
    for df in (fingerprint.fingerprints(none), tokencount.token_counts(none, BYTES), packing.pack_documents(none, BYTES), sharding.shard(none), idstore.store_and_read(none, WORDS), linededup.repeated_lines(none), simhash.near_duplicates(none), topk.top_k(spark.createDataFrame([], "vec_id long, embedding array<float>"))):
        assert df.count() == 0


def test_lines_of_any_length(spark):
    import random

    def edits(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row = row, [i]
            for j, y in enumerate(b, 1):
                row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
        return row[-1]

    draw = random.Random(5)
    lines = sorted({"".join(draw.choices("abcdefgh", k=draw.randint(1, 12))) for _ in range(120)} | {"a", "é", "xy", "xyz"})
    docs = spark.createDataFrame([(i, line + "\n\n " + line) for i, line in enumerate(lines)], "doc_id long, text string")
    near = {a: [b for b in lines if b != a and edits(a, b) <= 2] for a in lines}
    got = {(r["doc_id"], r["line_no"]): r for r in linededup.repeated_lines(docs).collect()}
    assert set(got) == {(i, at) for i in range(len(lines)) for at in (0, 2)}
    for i, line in enumerate(lines):
        reached, todo = {line}, [line]
        while todo:
            for other in near[todo.pop()]:
                if other not in reached:
                    reached.add(other)
                    todo.append(other)
        for at in (0, 2):
            r = got[i, at]
            assert r["n_links"] == len(near[line]) and (r["class_doc"], r["class_line"]) == (lines.index(min(reached)), 0)
            assert r["repeated"] == ((r["class_doc"], r["class_line"]) != (i, at))


def test_lines_of_odd_rows(spark):
    a, b = "a line that two rows of one id have", "and another line that one has alone"
    many = [(5, a + "\n" + b, 1), (5, a, 2), (None, b, 3), (None, a + "\n\nx", 4), (7, a + "\n" + a, 5), (7, a + "\n" + a, 5), (8, "", 6), (9, None, 7), (10, "w" * 300_000 + "\n" + "w" * 300_001, 8)]
    docs = spark.createDataFrame(many, "doc_id long, text string, gone int")
    got = linededup.drop_repeated_lines(docs)
    assert got.columns == docs.columns
    kept = sorted((str(r["doc_id"]), r["text"], r["gone"]) for r in got.collect())
    texts = {(i, n): [] for i, _, n in many}
    for i, t, n in kept:
        texts[None if i == "None" else int(i), n].append(t)
    assert texts[None, 3] + texts[None, 4] == [b, a + "\n\nx"] and texts[5, 1] + texts[5, 2] == ["", ""]
    assert texts[7, 5] == ["", ""] and texts[8, 6] == [""] and texts[9, 7] == [None] and texts[10, 8] == ["w" * 300_000]
    rows_ = linededup.repeated_lines(docs).collect()
    assert len(rows_) == 3 + 3 + 4 + 2 and sum(not r["repeated"] for r in rows_) == 4
    assert {r["class_doc"] for r in rows_ if r["n_chars"] == len(a)} == {None}


def test_lines_that_share_a_hash(spark):
    one, two, three, far = "the first line of some length", "the first line of some lengths", "the last of all the lines here", "the last of all the lines there"
    lines = [(1, 10, one), (1, 11, far), (2, 12, two), (3, 13, three)]
    sigs = linededup.signatures([x for _, _, x in lines]).view("int64").tolist()
    df = spark.createDataFrame([(*x, s) for x, s in zip(lines, sigs, strict=True)], "line_id long, line_id2 long, line string, sig long")
    assert {tuple(r) for r in linededup.line_links(df).collect()} == {(1, 10, 2, 12), (1, 11, 3, 13)}
