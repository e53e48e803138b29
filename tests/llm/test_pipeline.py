"""The pipeline's stages on the smallest tables."""

from pyspark.sql import functions as F

import corpus_pipeline as cp

SF = "/root/testdata/sf0.001"


def without_repeats(docs):
    """doc_id -> (text, n_chars) without the lines whose class, by all pairs within two edits, has an earlier line."""
    rows = [(r["doc_id"], r["text"], r["n_chars"]) for r in docs.orderBy("doc_id").collect()]
    lines = [(i, at, line.strip(" \t\r")) for i, t, _ in rows for at, line in enumerate((t or "").split("\n"))]
    known = docs.sparkSession.createDataFrame([(x,) for x in sorted({x for _, _, x in lines if x})], "x string")
    near = known.crossJoin(known.select(F.col("x").alias("y"))).where("abs(length(x) - length(y)) <= 2 and x < y and levenshtein(x, y, 2) >= 0")
    root = {x: x for _, _, x in lines}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for r in near.collect():
        root[top(r["x"])] = top(r["y"])
    seen, gone = set(), {}
    for i, at, x in lines:
        if x and top(x) in seen:
            gone.setdefault(i, set()).add(at)
        seen.add(top(x))
    out = {}
    for i, t, n in rows:
        text = "\n".join(x for at, x in enumerate(t.split("\n")) if at not in gone[i]) if i in gone else t
        out[i] = (text, len(text) if i in gone else n)
    return out


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = docs.columns
    seen = [docs]
    for i, (_, stage) in enumerate(cp.STAGES):
        stage(spark, seen[-1], SF).write.parquet(f"{tmp_path}/{i}")
        seen.append(spark.read.parquet(f"{tmp_path}/{i}"))
    good, cleaned, unique, packed = seen[1:]
    assert good.columns == cleaned.columns == unique.columns == names
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    clean = labels.where("quality = 1").join(docs, "doc_id", "left_semi").count()
    assert good.join(labels.where("quality = 1"), "doc_id", "left_semi").count() >= 0.98 * clean
    assert good.join(labels.where("quality = 0"), "doc_id", "left_semi").count() <= 0.2 * labels.where("quality = 0").count()
    assert cleaned.count() == good.count()
    assert {r["doc_id"]: (r["text"], r["n_chars"]) for r in cleaned.collect()} == without_repeats(good)
    texts = unique.groupBy("text").count().where("count > 1").count()
    assert texts == 0
    assert {r["doc_id"] for r in packed.select("doc_id").collect()} == {r["doc_id"] for r in unique.select("doc_id").collect()}


def test_odd_rows(spark, tmp_path):
    rows = [(1, None, None, None), (2, "", "s", 0), (None, "text without an id", "s", 18), (3, "plain words in a row, and a line that says more", "s", 47)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _gone string, n_chars long")
    for _, stage in cp.STAGES[1:3]:
        docs = stage(spark, docs, SF)
        assert docs.columns == ["doc_id", "text", "_gone", "n_chars"]
    assert {r["doc_id"] for r in docs.collect()} == {1, None, 3}


def test_keep_one_takes_word_shingles_of_jaccard_08(spark):
    words = [f"w{i}" for i in range(200)]

    def changed(*at):
        return " ".join("new" + w if i in at else w for i, w in enumerate(words))

    # one changed word in the middle costs five shingles: 4 leave a Jaccard of 0.815, 5 of 0.774
    texts = [changed(), changed(20, 60, 100, 140), changed(10, 50, 90, 130, 170), "", None, " ".join(words[:3]), "W0 w1\nw2", " ".join(words) + " w0 w1 w2 w3 w4"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert sorted(r["doc_id"] for r in cp.keep_one(spark, docs, SF).collect()) == [0, 2, 3, 5]


def test_keep_one_finds_the_pairs_of_the_tables(spark):
    from hazejoin.llm.simhash import near_copies, shingles

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    sets = {r["doc_id"]: frozenset(shingles(r["text"] or "", 5).tolist()) for r in docs.collect()}
    holders: dict = {}
    for i, own in sets.items():
        for x in own:
            holders.setdefault(x, set()).add(i)
    root = {i: i for i in sets}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    empty = [i for i, own in sets.items() if not own]
    pairs = {(a, b) for ids in holders.values() if len(ids) > 1 for a in ids for b in ids if a < b} | {(empty[0], i) for i in empty[1:]}
    for a, b in pairs:
        shared = len(sets[a] & sets[b])
        if shared >= 0.8 * (len(sets[a]) + len(sets[b]) - shared):
            low, high = sorted((top(a), top(b)))
            root[high] = low
    assert {r["doc_id"]: r["component_id"] for r in near_copies(docs).collect()} == {i: top(i) for i in sets}


def test_repeated_lines_go_whatever_their_share(spark):
    shared = [f"a passage that several documents share, and this is line {x * 9} of it" for x in "abc"]
    own = "and a line that no other document has, with words of its own"
    docs = spark.createDataFrame([(1, "\n".join(shared), len("\n".join(shared))), (2, "\n".join([*shared, own]), 0), (3, "\n".join(shared), 0)], "doc_id long, text string, n_chars long")
    got = {r["doc_id"]: (r["text"], r["n_chars"]) for r in cp.drop_lines(spark, docs, SF).collect()}
    assert got == {1: ("\n".join(shared), len("\n".join(shared))), 2: (own, len(own)), 3: ("", 0)}
