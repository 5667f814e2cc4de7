"""Each operator against a plain version of its contract, on small tables with nulls, ties, repeats, empty and long texts."""

import base64
import hashlib
import itertools
import random
import re
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pytest

from oblink.llm import components, embedding_dedup, encoding, jaccard_join, kd_sharding, packing, positional_index, quality, suffix_trees, token_counts, toxicity, warc
from oblink.llm import registry as llm_registry
from oblink.llm import words as words_module
from oblink.llm.sketch import Sieve, split_by
from oblink.llm.words import SLICE_BYTES, slices, split_words

SF = "/root/testdata/sf0.001"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Columns whose names the operators use inside.
CLASH = ", shard int, set long, g long, th long, size long, length long, rep long, component_id long, score double"


def documents(spark, texts, clash=False):
    """texts: {doc_id: text} or a list of pairs."""
    pairs = list(texts.items()) if isinstance(texts, dict) else texts
    if clash:
        return spark.createDataFrame([(i, t, "en", None, 1, 1, 1, 1, 1, 1, 1, 1, 1, 1.0) for i, t in pairs], DOCS + CLASH)
    return spark.createDataFrame([(i, t, "en", f"s{k % 3}", len(t or "")) for k, (i, t) in enumerate(pairs)], DOCS)


def table(spark, name):
    return spark.read.parquet(f"{SF}/{name}.parquet")


def corpus(seed, n=60, vocabulary=40):
    """Texts with copies, near copies, shared passages and odd ones."""
    rng = random.Random(seed)
    words = [rng.choice(["ab", "été", "X", "漢字", "q9"]) + str(i) for i in range(vocabulary)]
    passage = [rng.choice(words) for _ in range(60)]
    out = {}
    for i in range(n):
        w = [rng.choice(words) for _ in range(rng.randrange(1, 120))]
        if i % 5 == 1:
            w = list(out[i - 1].split()) if out[i - 1] else w
            for _ in range(rng.randrange(3)):
                if w:
                    w[rng.randrange(len(w))] = rng.choice(words)
        if i % 7 == 3:
            w[len(w) // 2 : len(w) // 2] = passage[: rng.randrange(30, 60)]
        out[i] = rng.choice([" ", "  ", "\n", "\t"]).join(w)
    out |= {n: None, n + 1: "", n + 2: " \t\n", n + 3: "one", n + 4: "\x00 \x85 a b", n + 5: " ".join(passage * 40), n + 6: " ".join(["x"] * 300), n + 7: "y" * 5000}
    return out


# ---- words


@pytest.mark.parametrize("kind,pattern", [("space", r"[^\x20\x09-\x0D]+"), ("alnum", r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")])
def test_words_equal_the_patterns(kind, pattern):
    import pyarrow as pa

    texts = [t or "" for t in corpus(1).values()]
    got = []
    for _, _, data, bounds in slices(pa.array(texts), 300):
        w = split_words(data, bounds, kind, True)
        raw = data.tobytes()
        for t in range(len(bounds) - 1):
            got.append([raw[a:b].decode().translate(LOWER) for a, b in zip(w.start[w.first[t] : w.first[t + 1]], w.end[w.first[t] : w.first[t + 1]], strict=True)])
    assert got == [re.findall(pattern, t.translate(LOWER)) for t in texts]


def test_word_hashes_do_not_depend_on_place():
    import pyarrow as pa

    a, b = ("aa bb cc bb aa", "zz cc bb aa")
    (_, _, d, x) = next(slices(pa.array([a, b])))
    w = split_words(d, x, "space", False)
    assert w.hash[0] == w.hash[4] == w.hash[8] and w.hash[1] == w.hash[3] and len(set(w.hash.tolist())) == 4
    assert w.runs(3)[2] == w.runs(3)[6] and SLICE_BYTES > 0


#: Two words that a polynomial hash modulo 2**64 can't tell apart, whatever its odd base.
TWINS = ["a"]
for _ in range(10):
    TWINS = [TWINS[0] + TWINS[0].translate(str.maketrans("ab", "ba"))]
TWINS.append(TWINS[0].translate(str.maketrans("ab", "ba")))


def weak(monkeypatch, bits, but=()):
    """Word hashes of so few bits that unlike words share them; seeds in `but` stay as they are."""
    strong = words_module._hashes
    monkeypatch.setattr(words_module, "_hashes", lambda data, start, end, seed: strong(data, start, end, seed) & np.uint64((1 << bits) - 1 if seed not in but else (1 << 64) - 1))


def test_unlike_words_are_told_apart(monkeypatch):
    assert len(set(words_module.listed([x.encode() for x in TWINS]).hash.tolist())) == 2
    texts = [x.encode() for x in ["aa", "ab", "a", "b" * 64, "b" * 65, "c" * 64 + "d", "c" * 64 + "e", "a\x00", *TWINS]] * 2
    weak(monkeypatch, 1)
    w = words_module.listed(texts)
    n = words_module.numbers(w)
    assert [[a == b for b in n] for a in n] == [[a == b for b in texts] for a in texts]


# ---- 1


def test_embedding_dedup(spark):
    rng = np.random.default_rng(0)
    rows, base = [], rng.normal(size=(6, 8))
    for i in range(240):
        v = base[i % 6] + rng.normal(size=8) * (0.02 if i % 3 else 0.25)
        rows.append((i, v.tolist(), i % 2))
    rows += [(300, rows[0][1], 0), (301, rows[0][1], 0), (302, None, 0), (303, [0.0] * 8, 0), (304, [float("nan")] * 8, 0), (305, [float("inf")] * 8, 1), (306, rows[0][1], None), (307, [1.0], 0), (308, [], 0), (309, [1.0, None], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    ok = [(i, np.array(v, float), y) for i, v, y in rows if v and y is not None and None not in v and np.isfinite(v).all() and any(v)]
    links = defaultdict(set)
    for (i, a, x), (j, b, y) in itertools.combinations(ok, 2):
        if x == y and len(a) == len(b) and a @ b / np.linalg.norm(a) / np.linalg.norm(b) >= 0.98:
            links[i].add(j)
            links[j].add(i)
    least = {i: i for i, _, _ in rows}
    changed = True
    while changed:
        changed = False
        for i, own in links.items():
            m = min(least[i], *(least[j] for j in own))
            changed |= m != least[i]
            least[i] = m
    want = sorted((i, len(links[i]), least[i], least[i] == i) for i in least)
    for cell, block, most in ((1500, 4096, 4096), (20, 4096, 4096), (20, 16, 4096), (3, 4096, 2), (3, 8, 1)):
        assert sorted(map(tuple, embedding_dedup.near_duplicates(df, cell=cell, block=block, max_cells=most).collect())) == want
    assert embedding_dedup.near_duplicates(df.limit(0)).count() == 0


def test_embeddings_of_any_size_and_rows_that_share_an_id(spark):
    rows = [(1, [1.0, 0.0], 0), (1, [1.0, 0.0], 0), (1, [1.0, 0.01], 0), (2, [1e200, 1e198], 0), (3, [1e-200, 0.0], 0), (4, [0.0, 1e-300], 0), (1, [0.0, 1.0], 0), (None, [1.0, 0.0], 0)]
    df = spark.createDataFrame([(*r, 9, 9, "x") for r in rows], "vec_id long, embedding array<double>, label int, node long, n long, cell string")
    got = sorted(map(tuple, embedding_dedup.near_duplicates(df).collect()), key=str)
    assert got == sorted([(1, 4, 1, True), (1, 4, 1, True), (1, 4, 1, True), (2, 4, 1, False), (3, 4, 1, False), (4, 1, 1, False), (1, 1, 1, True), (None, 0, None, True)], key=str)


@pytest.mark.parametrize("at_once", [0, 500_000])
def test_components(spark, at_once):
    rng = random.Random(3)
    edges = [(rng.randrange(90), rng.randrange(90)) for _ in range(60)] + [(i, i + 1) for i in range(1000, 1040)] + [(5, 5)]
    least = {x: x for e in edges for x in e}
    for _ in range(60):
        for a, b in edges:
            least[a] = least[b] = min(least[a], least[b])
    got = {r[0]: r[1] for r in components.components(spark.createDataFrame(edges, "u long, v long"), at_once).collect()}
    linked = {x for a, b in edges if a != b for x in (a, b)}
    assert got == {x: least[x] for x in linked}
    assert components.components(spark.createDataFrame([], "u long, v long"), at_once).count() == 0


# ---- 2


def contaminated(docs, items):
    rule = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    windows = defaultdict(set)
    for i, t in items:
        w = rule.findall((t or "").translate(LOWER))
        for k in range(max(1, len(w) - 9) if w and i is not None else 0):
            windows[tuple(w[k : k + 10])].add(str(i))
    out = []
    for d, t in docs:
        w = rule.findall((t or "").translate(LOWER))
        hit, found = set(), set()
        for n in {len(k) for k in windows}:
            for k in range(len(w) - n + 1):
                if (key := tuple(w[k : k + n])) in windows:
                    hit.update(range(k, k + n))
                    found |= windows[key]
        out.append((d, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


@pytest.mark.parametrize("block", [16 << 20, 120])
def test_decontamination(spark, block):
    texts = list(corpus(2).items())
    texts += [(500, "Begin " + " ".join(texts[8][1].split()[:25]).upper()), (500, texts[8][1]), (None, texts[9][1]), (501, "The, short; item!")]
    items = [(1, texts[8][1]), (2, texts[9][1]), (2, texts[9][1]), (10, texts[9][1]), (3, "the SHORT item"), (4, None), (5, ""), (6, "!!"), (None, texts[10][1]), (7, "never there at all")]
    df, bench = documents(spark, texts, clash=True), spark.createDataFrame(items, "item_id long, text string")
    got = positional_index.digest(positional_index.decontaminate(df, bench, block_bytes=block))
    assert sorted(map(tuple, got.collect()), key=str) == contaminated(texts, items)
    assert positional_index.decontaminate(df.limit(0), bench).count() == 0
    assert positional_index.digest(positional_index.decontaminate(df, bench.limit(0))).where("contaminated").count() == 0


def test_near_items_against_brute_force(spark):
    texts = list(corpus(12, 30).items())
    items = [(k, " ".join((texts[k][1] or "").split()[3:9])) for k in range(12)] + [(3, "absent words here"), (50, None), (51, ""), (None, "x"), (52, "x")]
    rule = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    want = set()
    for i, x in items:
        t = rule.findall((x or "").translate(LOWER))
        need = {t[0], t[len(t) // 2], t[-1]} if t and i is not None else None
        for d, text in texts:
            w = rule.findall((text or "").translate(LOWER))
            if need and any(need <= set(w[k : k + 10]) for k in range(len(w))):
                want.add((d, str(i)))
    for block in (10_000, 4):
        got = positional_index.near_items(documents(spark, texts, clash=True), spark.createDataFrame(items, "item_id long, text string"), block=block)
        assert sorted(map(tuple, got.collect())) == sorted(want) and want


def test_words_with_equal_weak_hashes_are_no_hits(spark):
    texts, items = [(1, TWINS[0]), (2, TWINS[1]), (3, "x " + TWINS[1])], [(1, TWINS[0]), (2, "never " + TWINS[1])]
    got = positional_index.digest(positional_index.decontaminate(documents(spark, texts), spark.createDataFrame(items, "item_id long, text string")))
    assert sorted(map(tuple, got.collect()), key=str) == contaminated(texts, items)


def test_terms_with_one_hash_are_found_by_their_bytes(monkeypatch):
    weak(monkeypatch, 1)
    words = [f"w{k}".encode() for k in range(40)]
    known = words_module.listed(words[:20])
    order = np.argsort(known.hash, kind="stable")
    known = words_module.listed([words[k] for k in order])
    got = positional_index.located(words_module.listed(words), known)
    assert got.tolist() == [int(np.flatnonzero(order == k)[0]) if k < 20 else -1 for k in range(40)]


def test_proximity(spark):
    df = documents(spark, {1: "red a b c blue", 2: "red a b c d e f blue", 3: "blue red", 4: "red", 5: None})
    index = positional_index.build_index(df)
    got = positional_index.proximity(index, {"rb": ["Red", "blue"], "none": ["absent", "red"]}, 5).collect()
    assert sorted((r["doc_id"], r["query"]) for r in got) == [(1, "rb"), (3, "rb")]
    known = positional_index.windows([(1, "red blue")], 2).vocabulary
    words = {k: known.data[a:b].tobytes() for k, (a, b) in enumerate(zip(known.start, known.end, strict=True))}
    assert {words[r["term"]]: r["n"] for r in positional_index.term_counts(index, known).collect()} == {b"red": 4, b"blue": 3}


# ---- 3


@pytest.mark.parametrize("law", ["bytes", "rows", "key"])
def test_sharding(spark, law):
    texts = list(corpus(4, 400).items()) + [(7, "again"), (7, "again"), (None, "no id")]
    got = kd_sharding.shard(documents(spark, texts, clash=True), 6, law).collect()
    assert sorted((r["doc_id"], r["size"], r["text_crc32"]) for r in got if r["doc_id"] is not None) == sorted((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t in texts if i is not None)
    by, rows = Counter(), defaultdict(list)
    for r in got:
        by[r["shard"]] += r["size"]
        rows[r["shard"]].append(r["slot"])
    assert set(rows) == set(range(6)) and all(sorted(v) == list(range(len(v))) for v in rows.values())
    if law == "bytes":
        assert max(by.values()) - min(by.values()) <= 2 * max(len((t or "").encode()) + 16 for _, t in texts)
        assert all(r["grown_shard"] is None for r in got)
    elif law == "rows":
        assert max(map(len, rows.values())) - min(map(len, rows.values())) <= 1
    else:
        assert all(r["grown_shard"] in (r["shard"], 6) for r in got) and any(r["grown_shard"] == 6 for r in got)
    assert kd_sharding.shard(documents(spark, {1: "x"}).limit(0), 6, law).count() == 0


# ---- 4


def test_warc_round_trip(spark, tmp_path):
    pages = [(i, f"http://www.b{i % 3}.example.com/p{i}?q#f", f"<p>{i % 7}</p>é") for i in range(60)] + [(60, None, None), (61, "not a url", ""), (5, "http://x.org", "<p>5</p>é"), (None, "http://y.org/", "alone"), (62, "http://z.org/\r\nX: y", "a\r\n\r\nb")]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(3)
    first = {}
    for i, _, t in pages:
        if i is not None:
            first[t or ""] = min(first.get(t or "", i), i)
    got = warc.archive(df, archive_bytes=2000).collect()
    want = []
    for i, _, t in pages:
        raw = (t or "").encode()
        f = first.get(t or "")
        own = f is None or i == f
        want.append((i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), "response" if own else "revisit", None if own else f))
    assert sorted((tuple(r)[:5] for r in got), key=str) == sorted(want, key=str)
    keys = [(r["urlkey"], r["ts"]) for r in got]
    assert keys == sorted(keys) and keys[0][0].startswith(")")
    assert {r["record_type"] for r in warc.archive(df, least_bytes=10**6).collect()} == {"response"}
    assert warc.archive(df.limit(0)).count() == 0


def test_loser_tree():
    rng = random.Random(1)
    for k in (0, 1, 2, 3, 5, 8, 13):
        runs = [sorted((rng.randrange(20), r) for _ in range(rng.randrange(0, 9))) for r in range(k)]
        assert list(warc.LoserTree([iter(r) for r in runs])) == sorted(itertools.chain(*runs))


def test_warc_odd_rows(spark):
    rows = [(1, "http://a.org/x", "long " * 300_000, 5, "r"), (2, None, "long " * 300_000, 5, "r"), (None, "http://a.org/x", None, 5, "r"), (None, "http://a.org/x", None, 5, "r"), (3, "", "", 5, "r")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, ts long, run string")
    got = warc.archive(pages.repartition(1))
    found = sorted(((r["page_id"], r["payload_bytes"], r["record_type"], r["refers_to"]) for r in got.collect()), key=str)
    assert found == sorted([(1, 1_500_000, "response", None), (2, 1_500_000, "revisit", 1), (None, 0, "revisit", 3), (None, 0, "revisit", 3), (3, 0, "response", None)], key=str)
    few = warc.merge_runs(spark.createDataFrame([], warc.CAPTURE)).collect()
    assert few == []


def test_merge_is_in_global_order(spark):
    rng = random.Random(2)
    rows = [(i, 1, "d", "response", None, f"u{rng.randrange(5)}", rng.randrange(9), f"run{i % 7}", 0) for i in range(500)]
    by = defaultdict(list)
    for r in rows:
        by[r[7]].append(r)
    rows = [(*r[:8], k) for own in by.values() for k, r in enumerate(sorted(own, key=lambda r: (r[5], r[6], r[0])))]
    got = warc.merge_runs(spark.createDataFrame(rows, warc.CAPTURE), range_rows=60)
    assert got.rdd.getNumPartitions() > 4
    found = [(r["urlkey"], r["ts"], r["page_id"]) for r in got.collect()]
    assert found == sorted(found) and len(found) == 500


# ---- 5, 9


ODD = ["", "a", " ", "\n\n \t", "word " * 3000, "x" * 3000, "no  double   spaces\t\t here\r\n" * 200, "<|endoftext|> and <|endoftext|>", "don't we'll I'd 12345 ½ ñandú 漢字漢字 🙂🙂    end", "!?#" * 500, " 　 ".join("été" for _ in range(700)), "!\x1c! a\x1c\x1d b\x85c\xa0d\u1680e\u2028f \u3000 " * 60]


@pytest.mark.parametrize("exact", [False, True])
def test_long_texts_are_spliced_exactly(exact):
    path = token_counts.default_path()
    t, own = encoding.tokenizer(path), encoding.encoder(path, exact)
    assert (own.fast is None) == exact
    for text in ODD:
        for chunk, overlap in ((64, 4), (300, 16), (1000, 64)):
            assert list(token_counts.encode_long(own, text, chunk, overlap)) == t.encode(text, add_special_tokens=False).ids


def test_token_counts(spark):
    texts = [*enumerate(ODD), (None, "x y"), (3, "x y"), (3, "x y"), (77, None)]
    t = encoding.tokenizer(token_counts.default_path())
    want = sorted((i, len((x or "").encode()), n := len(t.encode(x or "", add_special_tokens=False).ids), n > 1024) for i, x in texts if i is not None)
    got = token_counts.count_tokens(documents(spark, texts, clash=True), chunk=500)
    assert sorted(tuple(r) for r in got.collect() if r["doc_id"] is not None) == want and got.count() == len(texts)
    assert token_counts.count_tokens(documents(spark, texts).limit(0)).count() == 0


def test_packing(spark):
    texts = [*enumerate(ODD), *((100 + i, "ab cd " * (i % 90)) for i in range(300)), (None, "x y"), (3, "x y"), (3, "x y"), (77, None)]
    t = encoding.tokenizer(token_counts.default_path())
    got = packing.pack(documents(spark, texts, clash=True), with_ids=True).collect()
    bins = defaultdict(list)
    for r in got:
        assert zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"] and len(r["ids"]) == r["length"]
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for v in bins.values():
        at = 0
        for o, n in sorted(v):
            assert o == at
            at += n
        assert at <= 1024
    once = {i: x for i, x in texts if i not in (None, 3)}
    by = defaultdict(list)
    for r in sorted(got, key=lambda r: r["piece"]):
        by[r["doc_id"]].append(r)
    total = 0
    for i, x in once.items():
        ids = [*t.encode(x or "", add_special_tokens=False).ids, 2]
        assert [k for r in by[i] for k in r["ids"]] == ids
        assert [r["start"] for r in by[i]] == [0, *np.cumsum([r["length"] for r in by[i]])[:-1]]
        assert all(r["length"] == 1024 for r in by[i][1:])
        total += len(ids)
    assert len(bins) <= 1.05 * total / 1024 + 2
    assert packing.pack(documents(spark, texts).limit(0)).count() == 0


def held_together(texts, own):
    t = encoding.tokenizer(token_counts.default_path())
    for k in range(0, len(texts), 5000):
        part = texts[k : k + 5000]
        assert [list(x) for x in token_counts.encode_texts(own, part)] == [e.ids for e in t.encode_batch_fast(part, add_special_tokens=False)]


def test_fast_encoder_gives_the_librarys_ids():
    """On all texts of the largest given table, odd ones, and some of a megabyte."""
    import pyarrow.parquet as pq

    own = encoding.encoder(token_counts.default_path())
    assert own.fast is not None
    held_together(ODD + ["y" * 1_000_000, " " * 1_000_000, "\n" * 400_000 + "a", "é漢 " * 300_000, "1" * 1_000_000], own)
    held_together([x or "" for x in pq.read_table("/root/testdata/sf0.1/documents.parquet", columns=["text"])["text"].to_pylist()], own)


def test_fast_encoder_splits_every_code_point_alike():
    own = encoding.encoder(token_counts.default_path())
    points = [chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000]
    held_together(["".join(f"a{c} {c}1{c}." for c in points[k : k + 40]) for k in range(0, len(points), 40)], own)


def test_fast_encoder_is_left_for_the_library_where_they_differ(tmp_path):
    path = token_counts.default_path()
    own = encoding.Encoder(path)
    plain, texts = own.fast, [f"text {k}" for k in range(400)]

    class Other:
        def encode(self, text, allowed_special):
            return plain.encode(text, allowed_special=allowed_special)[1:]

    own.fast = Other()
    with pytest.warns(UserWarning):
        assert own.ids(texts) == [plain.encode(x) for x in texts] and own.fast is None
    (tmp_path / "own.json").write_text(Path(path).read_text().replace('"add_prefix_space":false', '"add_prefix_space":true').replace('"add_prefix_space": false', '"add_prefix_space": true'))
    (tmp_path / "own.tiktoken").write_bytes(Path(path.removesuffix(".json") + ".tiktoken").read_bytes())
    with pytest.warns(UserWarning):
        assert encoding.Encoder(str(tmp_path / "own.json")).fast is None


@pytest.mark.parametrize("seed", range(6))
def test_plan_holds_every_piece_once(seed):
    rng = random.Random(seed)
    counts = {rng.randrange(1, 101): rng.randrange(1, 60) for _ in range(rng.randrange(1, 40))}
    kinds = packing.plan(counts, 100)
    packed = Counter()
    for n, items in kinds:
        assert n > 0 and sum(items) <= 100 and sum(x > 33 for x in items) <= 2
        for x in items:
            packed[x] += n
    assert packed == counts
    bins, best = sum(n for n, _ in kinds), []
    for x in sorted((x for x, c in counts.items() for _ in range(c)), reverse=True):
        fit = min((b for b in range(len(best)) if best[b] >= x), key=lambda b: best[b], default=None)
        if fit is None:
            best.append(100 - x)
        else:
            best[fit] -= x
    assert bins <= 1.03 * len(best) + 1
    assert packing.plan({}, 100) == []


# ---- 6, 8


def auc(score, y):
    order = np.argsort(score, kind="stable")
    rank = np.empty(len(score))
    rank[order] = np.arange(len(score))
    return (rank[y == 1].sum() - y.sum() * (y.sum() - 1) / 2) / (y.sum() * (len(y) - y.sum()))


@pytest.mark.parametrize("module,label,least", [(toxicity, "toxic", 0.75), (quality, "quality", 0.85)])
def test_classifiers_on_held_out_documents(spark, module, label, least):
    base = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{base}/{n}.parquet") for n in ("documents", "labels"))
    got = {r["doc_id"]: r for r in module.score(docs, module.fit(docs, labels)).collect()}
    y = {r["doc_id"]: r[label] for r in labels.collect()}
    assert len(got) == docs.count() and all(0 <= r["score"] <= 1 for r in got.values())
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 3 == 1) for i, r in got.items())
    held = [i for i in y if got[i]["held_out"]]
    assert auc(np.array([got[i]["score"] for i in held]), np.array([y[i] for i in held])) > least
    assert all(r["predicted"] == int(r["score"] >= (0.7 if label == "toxic" else 0.5)) for r in got.values())


@pytest.mark.parametrize("module", [toxicity, quality])
def test_classifiers_without_labels_and_odd_rows(spark, module):
    docs = documents(spark, [(1, None), (2, ""), (None, "x"), (3, "a b"), (3, "a b"), (4, "z" * 20_000)], clash=True)
    labels = spark.createDataFrame([(1, None, None), (None, 1, 1), (3, 1, 0)], "doc_id long, quality int, toxic int")
    for own in (labels, labels.limit(0)):
        got = module.score(docs, module.fit(docs, own)).collect()
        assert len(got) == 6 and all(0 <= r["score"] <= 1 for r in got)
    assert module.score(docs.limit(0), module.fit(docs.limit(0), labels)).count() == 0


# ---- 7


def cut(texts, words):
    tokens = [(i, (t or "").encode().split()) for i, t in texts]
    seen = Counter(tuple(w[k : k + words]) for _, w in tokens for k in range(len(w) - words + 1))
    out = []
    for i, w in tokens:
        gone = [False] * len(w)
        for k in range(len(w) - words + 1):
            if seen[tuple(w[k : k + words])] > 1:
                gone[k : k + words] = [True] * words
        out.append((i, len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone, strict=True) if not g)).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("words,prefix", [(35, 8), (12, 3)])
@pytest.mark.parametrize("largest", [20_000, 1])
def test_substring_dedup(spark, words, prefix, largest, monkeypatch):
    monkeypatch.setattr(suffix_trees, "LARGEST", largest)
    texts = list(corpus(7).items()) + [(3, "same id other text"), (None, "no id " * 40), (200, "a b " * 100), (200, "a b " * 100)]
    got = suffix_trees.deduplicate(documents(spark, texts, clash=True), words, prefix)
    assert sorted(map(tuple, got.collect()), key=str) == cut(texts, words)
    assert suffix_trees.deduplicate(documents(spark, texts).limit(0)).count() == 0


@pytest.mark.parametrize("largest", [2, 9])
def test_substring_dedup_splits_large_prefixes(spark, largest, monkeypatch):
    """A passage in many unlike texts: its prefix is over the limit, and those that take its place are grown again."""
    split = []
    monkeypatch.setattr(suffix_trees, "_grown", lambda rows, group, words, f=suffix_trees._grown: split.append((len(group), rows.count())) or f(rows, group, words))
    rng = random.Random(3)
    passage = [f"p{i}" for i in range(50)]
    texts = list(corpus(11).items())
    for k in range(30):
        w = [f"w{rng.randrange(1000)}" for _ in range(40)]
        w[20:20] = passage[rng.randrange(3) : rng.randrange(25, 50)]
        texts.append((100 + k, " ".join(w)))
    got = suffix_trees.deduplicate(documents(spark, texts), largest=largest)
    assert sorted(map(tuple, got.collect()), key=str) == cut(texts, 35)
    assert any(group > 1 and n for group, n in split)


def test_words_with_equal_weak_hashes_are_not_repeats(spark):
    lead = [f"w{k}" for k in range(34)]
    texts = [(1, " ".join([*lead, TWINS[0]])), (2, " ".join([*lead, TWINS[1]])), (3, " ".join(["x", *lead, TWINS[1], "y"]))]
    assert sorted(map(tuple, suffix_trees.deduplicate(documents(spark, texts)).collect()), key=str) == cut(texts, 35)
    with pytest.raises(ValueError):
        suffix_trees.deduplicate(documents(spark, texts), 100, 8)
    long = [(k, " ".join(f"w{k % 2}-{i}" for i in range(130))) for k in range(4)]
    assert sorted(map(tuple, suffix_trees.deduplicate(documents(spark, long), 100, 39).collect()), key=str) == cut(long, 100)


def test_suffix_array():
    rng = random.Random(5)
    x = np.array([rng.randrange(3) for _ in range(200)])
    for depth in (1, 5, 35, 200):
        order, rank, levels = suffix_trees.suffix_array(x, depth)
        want = sorted(range(len(x)), key=lambda i: (x[i : i + depth].tolist(), i))
        assert [x[i : i + depth].tolist() for i in order] == [x[i : i + depth].tolist() for i in want]
        a, b = np.array([rng.randrange(200) for _ in range(300)]), np.array([rng.randrange(200) for _ in range(300)])
        a, b = a[a != b], b[a != b]
        same = [next((k for k in range(depth) if max(i, j) + k >= 200 or x[i + k] != x[j + k]), depth) for i, j in zip(a, b, strict=True)]
        assert suffix_trees.common(a, b, levels, depth).tolist() == same


def test_maximal_repeats():
    got = suffix_trees.repeats([list("xabcdey"), list("zabcdew"), list("abc")], 3)
    spans = sorted(sorted(x) for x in got)
    assert [(0, 1, 6), (1, 1, 6)] in spans and any(len(x) == 3 for x in spans)


# ---- 10


def linked(texts, percent=80):
    sets = {}
    for i, t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(LOWER))
        sets[i] = frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])
    least = {i: i for i in sets}
    edges = [(a, b) for a, b in itertools.combinations(sets, 2) if sets[a] | sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    for _ in range(len(sets)):
        for a, b in edges:
            least[a] = least[b] = min(least[a], least[b])
    return sorted((i, len(sets[i]), least[i]) for i in sets)


@pytest.mark.parametrize("block", [1024, 4])
def test_jaccard_join(spark, block, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK", block)
    rng = random.Random(11)
    texts = list(corpus(10).items())
    base = [f"w{rng.randrange(500)}" for _ in range(60)]
    for k in range(60):  # a family whose members link with some of the others only
        w = list(base)
        for _ in range(rng.randrange(5)):
            w[rng.randrange(len(w))] = f"v{rng.randrange(500)}"
        texts.append((1000 + k, " ".join(w)))
    texts += [(2000, "ONE"), (2001, "a b c d"), (2002, "A  b\nC d"), (2003, "a b c d e")]
    got = jaccard_join.join(documents(spark, texts, clash=True))
    assert sorted(map(tuple, got.collect())) == linked(texts)
    again = jaccard_join.join(documents(spark, [*texts, texts[5], (None, texts[5][1])])).collect()
    assert len(again) == len(texts) + 2 and [r["component_id"] for r in again if r["doc_id"] is None] == [None]
    assert jaccard_join.join(documents(spark, texts).limit(0)).count() == 0


def test_bitmaps_bound_distances_from_below():
    rng = np.random.default_rng(2)
    sets = [np.unique(rng.integers(0, 2**63, n).astype(np.uint64)) for n in (1, 30, 300, 3000)]
    sets += [np.unique(np.concatenate([s[: len(s) * 9 // 10], rng.integers(0, 2**63, len(s) // 5).astype(np.uint64)])) for s in sets[1:]]
    h, t = np.concatenate(sets), np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    maps, at = jaccard_join.bitmaps(h, t, np.array([len(s) for s in sets]))
    a, b = (np.array(x) for x in zip(*itertools.product(range(len(sets)), repeat=2), strict=True))
    got = jaccard_join.apart(maps, at[a], np.diff(at)[a], maps, at[b], np.diff(at)[b])
    for k, (i, j) in enumerate(zip(a, b, strict=True)):
        assert got[k] <= len(np.setxor1d(sets[i], sets[j]))
        assert i != j or got[k] == 0


# ---- shared


def test_sieve_never_loses_a_key(spark):
    df = documents(spark, {i: str(i) for i in range(200)})
    wanted = spark.createDataFrame([(i,) for i in range(0, 200, 7)], "doc_id long")
    rest, some = split_by(df, df["doc_id"], wanted)
    assert {r["doc_id"] for r in some.collect()} >= set(range(0, 200, 7)) and rest.count() + some.count() == 200
    assert not Sieve.of(wanted.limit(0)).passes(np.arange(50)).any()


def test_registered_queries():
    names = list(llm_registry.queries())
    ops = [n for n in names if n.startswith("op")]
    assert [int(re.match(r"op(\d+)_", n)[1]) for n in ops] == list(range(1, 11))
    assert set(names) - set(ops) == {"near_benchmark_items", "law_kd_sharding", "law_packing"} and set(llm_registry.oracle_sql()) <= set(names)


def test_words_with_equal_weak_hashes_do_not_link(spark):
    texts = [(1, TWINS[0]), (2, TWINS[1]), (3, "a b c d " + TWINS[0]), (4, "a b c d " + TWINS[1]), (5, TWINS[1])]
    assert sorted(map(tuple, jaccard_join.join(documents(spark, texts)).collect())) == linked(texts)


def test_shingles_with_one_hash_are_reported(monkeypatch):
    weak(monkeypatch, 2, but=[1])
    text = " ".join(f"w{k}" for k in range(300)).encode()
    data, bounds = np.frombuffer(text + text, np.uint8), np.array([0, len(text), 2 * len(text)])
    assert jaccard_join.shingle_sets(data, bounds, 1)[2].tolist() == [0, 1]
    assert jaccard_join.shingle_sets(data, bounds, 1, 1)[2].tolist() == []
    repeated = b"a b c d e " * 30
    assert jaccard_join.shingle_sets(np.frombuffer(repeated, np.uint8), np.array([0, len(repeated)]), 5, 1)[2].tolist() == []


@pytest.mark.parametrize("what", ["collided", "set2", "seq"])
def test_a_collision_begins_again(spark, monkeypatch, what):
    """Seed 0 reports unlike shingles under one hash, or puts unlike sets under one name."""
    from pyspark.sql import functions as F

    seeds, plain = [], jaccard_join.summaries

    def bad(texts, words, seed):
        seeds.append(seed)
        out = plain(texts, words, seed)
        if seed:
            return out
        if what == "collided":
            return out.withColumn("collided", F.lit(True))
        one = out.withColumn("set", F.when(F.col("set").isNotNull(), 7))
        return one if what == "set2" else one.withColumn("set2", F.lit(7).cast("long"))

    monkeypatch.setattr(jaccard_join, "summaries", bad)
    texts = list(corpus(3, 20).items())
    assert sorted(map(tuple, jaccard_join.join(documents(spark, texts)).collect())) == linked(texts) and seeds == [0, 1]
    with pytest.raises(jaccard_join.Collision):
        jaccard_join.join(documents(spark, texts), seeds=1)


def test_one_set_in_several_orders(spark):
    texts = [(k, "a b c d e " * (5 + k)) for k in range(6)] + [(9, "e a b c d " * 9)]
    assert sorted(map(tuple, jaccard_join.join(documents(spark, texts)).collect())) == linked(texts)


def test_only_empty_texts(spark):
    texts = [(1, None), (2, ""), (3, " \n"), (None, None)]
    df = documents(spark, texts)
    assert sorted(map(tuple, jaccard_join.join(df).collect()), key=str) == sorted([(1, 0, 1), (2, 0, 2), (3, 0, 3), (None, 0, None)], key=str)
    assert sorted(map(tuple, suffix_trees.deduplicate(df).collect()), key=str) == cut(texts, 35)
    assert not positional_index.digest(positional_index.decontaminate(df, table(spark, "benchmark"))).where("n_words > 0 or contaminated").count()
    assert token_counts.count_tokens(df).where("n_tokens = 0 or doc_id = 3").count() == 4
    assert packing.pack(df).where("length = 1").count() >= 3


def test_spread_of_document_pivots(spark):
    a, b, c = ("a b c d e f g h i j", "k l m n o p q r s t", "u v w x y z 1 2 3 4")
    got = jaccard_join.spread(documents(spark, {1: a, 2: b, 3: a, 4: None}), 10).first()
    assert tuple(got) == (3, 0, 1.67)  # texts of one copy meet both of its pivots
    got = jaccard_join.spread(documents(spark, {1: a, 2: b, 3: c}), 1).first()
    assert got["documents"] == 3 and got["far_from_all"] == 2
    assert jaccard_join.spread(documents(spark, {1: None}), 5).first()["documents"] == 0
