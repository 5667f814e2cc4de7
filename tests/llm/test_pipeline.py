"""The pipeline's stages on planted cases, and run() on a small table."""

import random
import re
import zlib

import corpus_pipeline as pipeline
from test_operators import contaminated, cut, linked

from oblink.llm import suffix_trees

SF = "/root/testdata/sf0.001"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in texts], "doc_id long, text string, lang string, source string, n_chars long")


def prose(seed, n=80):
    rng = random.Random(seed)
    return " ".join(rng.choice(["al", "be", "ce", "du"]) + str(rng.randrange(3000)) for _ in range(n))


def kept(df):
    assert df.columns == COLUMNS
    return {r["doc_id"]: r["text"] for r in df.collect()}


def test_near_copies_leave_one(spark):
    a, b = prose(1), prose(2)
    near = " ".join(a.split()[:-1] + ["other"])
    texts = [(1, a), (2, near), (3, a), (4, b), (5, None), (6, ""), (7, b), (None, prose(3)), (8, prose(4)), (8, prose(4))]
    got = pipeline.drop_near_copies(spark, docs(spark, texts), SF)
    assert sorted(r["doc_id"] for r in got.collect() if r["doc_id"] is not None) == [1, 4, 5, 6, 8] and got.count() == 6


def test_repeats_are_cut_and_clean_texts_kept(spark):
    p = prose(9, 60)
    texts = [(1, prose(1) + " " + p), (2, p + "\n" + prose(2)), (3, "clean   text,\n untouched"), (4, None)]
    got = pipeline.cut_repeats(spark, docs(spark, texts), SF)
    assert kept(got) == {1: prose(1), 2: prose(2), 3: texts[2][1], 4: None}
    assert {r["doc_id"]: r["n_chars"] for r in got.collect()}[1] == len(prose(1))


def test_repeats_of_a_prefix_over_the_limit_are_cut(spark, monkeypatch):
    monkeypatch.setattr(suffix_trees, "LARGEST", 4)
    p = prose(9, 60).split()
    parts = [" ".join(p[k % 5 :]) if k % 2 else " ".join(p[: 60 - k % 5]) for k in range(20)]
    texts = [(k, f"{prose(20 + k)} {part} {prose(50 + k)}") for k, part in enumerate(parts)]
    got = kept(pipeline.cut_repeats(spark, docs(spark, texts), SF))
    assert got == {k: f"{prose(20 + k)} {prose(50 + k)}" for k in range(20)}


def test_contaminated_documents_go(spark):
    item = spark.read.parquet(f"{SF}/benchmark.parquet").first()["text"]
    texts = [(1, prose(1) + " " + item.upper()), (2, prose(2)), (None, item), (3, None)]
    got = pipeline.drop_contaminated(spark, docs(spark, texts), SF)
    assert kept(got) == {2: texts[1][1], 3: None}


def test_empty_tables_pass_through(spark):
    none = docs(spark, [(1, "x")]).limit(0)
    for _, stage in pipeline.STAGES:
        assert stage(spark, none, SF).count() == 0


def test_run_is_the_stages_in_order(spark):
    out = spark.read.parquet(f"{SF}/documents.parquet")
    n = [out.count()]
    for name, stage in pipeline.STAGES[:-1]:
        out = spark.createDataFrame(stage(spark, out, SF).collect(), out.schema)
        n.append(out.count())
    assert n == sorted(n, reverse=True) and n[-1] > n[0] // 2
    want = sorted(map(tuple, pipeline.STAGES[-1][1](spark, out, SF).select("doc_id", "piece", "start", "length", "ids_crc32").collect()))
    assert sorted(map(tuple, pipeline.run(spark, SF).select("doc_id", "piece", "start", "length", "ids_crc32").collect())) == want


def test_rows_that_share_an_id_are_told_apart(spark):
    a, b = prose(1), prose(2)
    texts = [(1, a), (1, b), (1, b), (2, a), (3, prose(3)), (None, b), (None, prose(4)), (4, None), (4, "")]
    got = pipeline.drop_near_copies(spark, docs(spark, texts), SF).collect()
    assert sorted(r["text"] for r in got if r["text"]) == sorted([a, b, prose(3), prose(4)]) and sum(not r["text"] for r in got) >= 1
    item = spark.read.parquet(f"{SF}/benchmark.parquet").first()["text"]
    got = pipeline.drop_contaminated(spark, docs(spark, [(1, a), (1, b + " " + item)]), SF)
    assert kept(got) == {1: a}


def test_toxic_documents_go_and_clean_ones_stay(spark, tmp_path):
    """The insult is learned from labelled rows; documents without labels that hold it go."""
    rng = random.Random(4)
    insults = ["wretchedoaf", "blitheringdolt", "pompousnitwit"]
    texts, labels = [], []
    for k in range(900):
        w = [rng.choice(["al", "be", "ce", "du", "en", "fa"]) + rng.choice(["ro", "si", "ta", "un", "ve"]) for _ in range(60)]
        bad = k % 3 == 0
        for _ in range(4 if bad else 0):
            w.insert(rng.randrange(len(w)), rng.choice(insults))
        texts.append((k, " ".join(w)))
        if k < 700:
            labels.append((k, 1, int(bad)))
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = set(kept(pipeline.drop_toxic(spark, docs(spark, texts), str(tmp_path))))
    toxic = [k for k, _ in texts if k % 3 == 0 and (k >= 700 or zlib.crc32(str(k).encode()) % 3 == 1)]
    clean = [k for k, _ in texts if k % 3]
    assert sum(k in got for k in toxic) <= 0.05 * len(toxic) and sum(k in got for k in clean) >= 0.98 * len(clean)


CLASH = ["_id", "gone", "th", "kept", "_pipeline", "component_id", "set", "score", "shard", "length"]


def test_stages_keep_other_columns_and_long_texts(spark):
    p = prose(9, 60)
    item = spark.read.parquet(f"{SF}/benchmark.parquet").first()["text"]
    long = " ".join(prose(50 + k, 400) for k in range(60))
    texts = [(1, prose(1) + " " + p), (2, p + " " + prose(2)), (3, prose(3)), (4, prose(3)), (5, prose(5) + " " + item), (6, long), (7, None), (None, "")]
    own = docs(spark, texts).selectExpr("*", *[f"doc_id + {k} AS {c}" for k, c in enumerate(CLASH)])
    out = own
    for _, stage in pipeline.STAGES[:-1]:
        out = spark.createDataFrame(stage(spark, out, SF).collect(), out.schema)
        assert out.columns == own.columns
    got = {r["doc_id"]: r for r in out.collect()}
    assert {k: r["text"] for k, r in got.items()} == {1: prose(1), 2: prose(2), 3: prose(3), 6: long, 7: None, None: ""}
    assert all(r[c] == k + i for k, r in got.items() if k is not None for i, c in enumerate(CLASH))
    assert {r["doc_id"] for r in pipeline.pack(spark, out, SF).collect()} == set(got)


def test_run_against_plain_stages(spark, tmp_path):
    """All stages but the first, which has no labels here and so rejects nothing, by brute force."""
    rng = random.Random(8)
    items = [(k, prose(1000 + k, 14)) for k in range(5)]
    passage = prose(77, 50)
    texts = []
    for k in range(120):
        w = prose(k, rng.randrange(1, 150)).split()
        if k % 6 == 1:
            w = texts[k - 1][1].split()
            w[len(w) // 2] = "changed"
        if k % 10 == 4:
            w[len(w) // 2 : len(w) // 2] = passage.split()
        if k % 15 == 7:
            w[3:3] = items[k % 5][1].upper().split()
        texts.append((k, " ".join(w)))
    base = str(tmp_path)
    docs(spark, texts).write.parquet(f"{base}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{base}/labels.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{base}/benchmark.parquet")
    left = dict(texts)
    left = {i: left[i] for i, _, least in linked(list(left.items())) if i == least}
    found = {i: n for i, _, n, _ in cut(list(left.items()), 35)}
    seen = {}
    for i, t in left.items():
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        for k in range(len(w) - 34):
            seen.setdefault(tuple(w[k : k + 35]), []).append((i, k))
    gone = {(i, k + j) for own in seen.values() if len(own) > 1 for i, k in own for j in range(35)}
    left = {i: (" ".join(w for j, w in enumerate(t.split()) if (i, j) not in gone) if found[i] else t) for i, t in left.items()}
    hit = {r[0] for r in contaminated(list(left.items()), items) if r[5]}
    left = {i: t for i, t in left.items() if i not in hit}
    want = sorted(map(tuple, pipeline.pack(spark, docs(spark, list(left.items())), base).select("doc_id", "piece", "start", "length", "ids_crc32").collect()))
    assert sorted(map(tuple, pipeline.run(spark, base).select("doc_id", "piece", "start", "length", "ids_crc32").collect())) == want
    assert 60 < len(left) < 110 and gone and hit
