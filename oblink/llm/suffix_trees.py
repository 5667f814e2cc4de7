"""Substring dedup with prefix-partitioned suffix trees.

A window of `words` words is repeated if its word sequence starts anywhere else too: if it is a node of depth `words`
with two leaves or more in the suffix tree of all documents. The tree is never built whole:

* Its suffixes are sampled where that loses nothing. Each window's anchor is the word run of PREFIX words in it with the
  least hash; equal windows have equal anchors at the same place. So only one suffix in some fifteen is looked at, with
  the stretch of text that its windows span.
* Suffixes are partitioned by prefix. An anchor that is found once ends there. Suffixes with equal stretches are one leaf
  with a count: a count of two or more settles all their windows.
* A prefix whose stretches differ gets a subtree. Prefixes are of variable length: one with more than `largest` unlike
  stretches is split into the suffixes that start at each of its windows, by prefixes that are doubled until a group fits
  or the prefix is the window itself, which is a node. Groups that fit are worked on in memory: a suffix array of their
  words, truncated at a window's length, and the common prefixes of its neighbours; runs of neighbours that share a
  window's length or more are the leaves of a deep internal node, and those windows are repeated.

Stretches are known by a 128-bit cryptographic digest of their words; in subtrees the words themselves are compared. 64-bit
hashes only choose anchors and partitions. Windows are judged on the input. Defined results: a null or empty text has no
words; a text shorter than a window loses nothing; repeated rows are repeated text, and a row without id is a document too;
rows that share an id are told apart by their texts' checksums; an empty table gives an empty result; other columns are
ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from oblink.llm.shared import drop_stored, release, stored
from oblink.llm.sketch import Sieve, texts_of
from oblink.llm.words import Words, mix, numbers, rolled, slices, split_words

WINDOW, PREFIX, LARGEST = 35, 8, 20_000
MOST_WINDOWS = 62  # of a stretch: its windows are bits of a long
ROW = "doc_id long, th long, named boolean, n_words long, digest string, g array<bigint>, u array<bigint>, v array<bigint>, s array<int>, n array<int>"
SUFFIX = "doc_id long, th long, g long, u long, v long, s int, n int"
STRETCH = "g long, u long, v long, m long, k int, n int, text binary"


def key_of(doc_id: Column, text: Column) -> Column:
    return F.coalesce(doc_id.cast("long"), F.xxhash64(text))


def anchored(w: Words, words: int, prefix: int) -> tuple[np.ndarray, ...]:
    """Runs of windows that share their anchor: text, first window, number of windows, hash of the prefix."""
    n = len(w.hash)
    none = tuple(np.zeros(0, t) for t in (int, int, int, np.uint64))
    if n < words:
        return none
    text = w.text_of()
    run = rolled(w.hash).runs(prefix)
    order = mix(run ^ np.uint64(0xA24BAED4963EE407))
    start = np.arange(n - words + 1)
    at = start + np.lib.stride_tricks.sliding_window_view(order, words - prefix + 1).argmin(axis=1)
    whole = text[: n - words + 1] == text[words - 1 :]
    start, at = start[whole], at[whole]
    if not len(start):
        return none
    new = np.flatnonzero(np.r_[True, (at[1:] != at[:-1]) | (start[1:] != start[:-1] + 1)])
    first, count = start[new], np.diff(np.r_[new, len(start)])
    return text[first], first, count, run[at[new]]


def joined(w: Words, bounds: np.ndarray, data: np.ndarray) -> tuple[bytes, np.ndarray]:
    """All words of a slice, one space between them, and where each begins there (and one place more)."""
    raw = data.tobytes()
    every = [x for a, b in zip(bounds, bounds[1:], strict=False) if (x := b" ".join(raw[a:b].split()))]  # bytes.split() parts at the six ASCII white spaces only
    return b" ".join(every), np.concatenate([[0], np.cumsum(w.end - w.start + 1)])


def _list(values: np.ndarray, bounds: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(values).cast(kind))


def scanned(texts: DataFrame, words: int, prefix: int) -> DataFrame:
    """A row for each document, with its sampled suffixes."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, data, bounds in slices(batch.column(3)):
                w = split_words(data, bounds, "space", False)
                text, first, count, g = anchored(w, words, prefix)
                at = np.searchsorted(text, np.arange(j - i + 1))
                raw, place = joined(w, bounds, data)
                digest = [hashlib.sha256(raw[a : max(a, b - 1)]).hexdigest() for a, b in zip(place[w.first], place[w.first[1:]], strict=False)]
                name = hashlib.blake2b
                named = b"".join([name(raw[a:b], digest_size=16).digest() for a, b in zip(place[first].tolist(), (place[first + count - 1 + words] - 1).tolist(), strict=True)])
                u = np.frombuffer(named, np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(i, j - i),
                        batch.column(1).slice(i, j - i),
                        batch.column(2).slice(i, j - i),
                        pa.array(w.counts()),
                        pa.array(digest),
                        _list(g.view(np.int64), at, pa.int64()),
                        _list(np.ascontiguousarray(u[:, 0]), at, pa.int64()),
                        _list(np.ascontiguousarray(u[:, 1]), at, pa.int64()),
                        _list(first - w.first[text], at, pa.int32()),
                        _list(count, at, pa.int32()),
                    ],
                    names=["doc_id", "th", "named", "n_words", "digest", "g", "u", "v", "s", "n"],
                )

    return texts.select("doc_id", "th", "named", "text").mapInArrow(scan, ROW)


def suffix_array(x: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray, list[tuple[int, np.ndarray]]]:
    """The places of x in the order of the `depth` items (or fewer, at the end) from each on; each place's rank, which
    two share if those items are equal; and the ranks by fewer items, by prefix doubling, from which common() reads."""
    rank = np.unique(x, return_inverse=True)[1].astype(np.int64)
    levels, length, n = [(1, rank)], 1, len(x)
    while length < depth and n and rank.max() + 1 < n:
        step = min(length, depth - length)
        after = np.zeros(n, np.int64)  # 0: the end
        after[: n - step] = rank[step:] + 1
        rank = np.unique(rank * (n + 1) + after, return_inverse=True)[1].astype(np.int64)
        length += step
        levels.append((length, rank))
    return np.argsort(rank, kind="stable"), rank, levels


def common(a: np.ndarray, b: np.ndarray, levels: list[tuple[int, np.ndarray]], depth: int) -> np.ndarray:
    """How many items, up to depth, the suffixes at a[k] and b[k] have in common."""
    out, n = np.zeros(len(a), np.int64), len(levels[0][1])
    for length, rank in reversed(levels):
        inside = (a + out < n) & (b + out < n) & (out + length <= depth)
        i = np.flatnonzero(inside)
        i = i[rank[a[i] + out[i]] == rank[b[i] + out[i]]]
        out[i] += length
    return out


def in_deep_nodes(x: np.ndarray, starts: np.ndarray, depth: int) -> np.ndarray:
    """Whether the suffix at each of these places is a leaf below an internal node of that depth or more."""
    _, rank, levels = suffix_array(x, depth)
    order = np.argsort(rank[starts], kind="stable")
    own = starts[order]
    deep = common(own[:-1], own[1:], levels, depth) >= depth
    out = np.zeros(len(starts), bool)
    out[order] = np.r_[False, deep] | np.r_[deep, False]
    return out


def repeats(sequences: list[list], depth: int) -> list[list[tuple[int, int, int]]]:
    """Maximal repeats of at least `depth` items of in-memory sequences: for each internal node that deep whose leaves
    are preceded by unlike items, its places as (sequence, first, end)."""
    number: dict = {}
    flat, owner, place = [], [], []
    for k, s in enumerate(sequences):
        flat += [number.setdefault(x, len(number)) for x in s] + [-1 - k]  # an end of its own: no suffix runs on into the next sequence
        owner += [k] * (len(s) + 1)
        place += range(len(s) + 1)
    x = np.array(flat, np.int64)
    order, _, levels = suffix_array(x, len(x))
    shared = np.append(common(order[:-1], order[1:], levels, len(x)), 0).tolist()
    found: list[list[tuple[int, int, int]]] = []
    stack: list[tuple[int, int]] = [(0, 0)]  # length and first leaf of the nodes on the path
    for k in range(1, len(order) + 1):
        length, first = shared[k - 1], k - 1
        while stack[-1][0] > length:
            deep, first = stack.pop()
            leaves = order[first:k].tolist()
            before = {(flat[i - 1] if place[i] else f"start {i}") for i in leaves}
            if deep >= depth and len(before) > 1:
                found.append(sorted((owner[i], place[i], place[i] + deep) for i in leaves))
        if stack[-1][0] < length:
            stack.append((length, first))
    return found


def _stretches(docs: DataFrame, leaves: DataFrame, words: int) -> DataFrame:
    """STRETCH: the words of the stretch of each leaf, from one document that holds it."""
    own = leaves.groupBy("rep.doc_id", "rep.th").agg(F.collect_list(F.struct("g", "u", "v", "m", "rep.s", "rep.n")).alias("leaves"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            every = batch.column(1).to_pylist()
            for i, j, data, bounds in slices(batch.column(0)):
                w = split_words(data, bounds, "space", False)
                raw, place = joined(w, bounds, data)
                rows = []
                for k in range(i, j):
                    for x in every[k]:
                        a = int(w.first[k - i]) + x["s"]
                        rows.append((x["g"], x["u"], x["v"], x["m"], 0, x["n"], raw[place[a] : place[a + x["n"] - 1 + words] - 1]))
                if rows:
                    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=["g", "u", "v", "m", "k", "n", "text"])

    held = texts_of(docs, own, ["th", "leaves"]).where(F.crc32(F.encode("text", "utf-8")) == F.col("th")).dropDuplicates(["doc_id", "th"])
    return held.select("text", "leaves").mapInArrow(cut, STRETCH)


def _grown(stretches: DataFrame, group: list[str], words: int) -> DataFrame:
    """(u, v, mask): which windows of a stretch are leaves of a deep node of its group's subtree; bit k is the k-th window."""

    def subtree(rows: pa.Table) -> pa.RecordBatch:
        text = rows.column("text").to_pylist()
        data = np.frombuffer(b" ".join(text), np.uint8)
        w = split_words(data, np.cumsum([0, *(len(x) + 1 for x in text[:-1]), len(text[-1])]), "space", False)
        n = rows.column("n").to_numpy().astype(np.int64)
        inner = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        deep = in_deep_nodes(numbers(w), np.repeat(w.first[:-1], n) + inner, words)
        mask = np.add.reduceat(np.where(deep, np.int64(1) << inner, 0), np.cumsum(n) - n) << rows.column("k").to_numpy().astype(np.int64)
        return pa.RecordBatch.from_arrays([*(rows.column(c).combine_chunks() for c in "uv"), pa.array(mask)], names=["u", "v", "mask"])

    def grow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            for part in (batch.slice(k, 2048) for k in range(0, batch.num_rows, 2048)):
                key = [part.column(c).to_numpy(zero_copy_only=False) for c in group]  # a prefix's name is a string
                change = np.flatnonzero(np.any([k[1:] != k[:-1] for k in key], axis=0)) + 1
                if held and any(held[-1].column(c)[-1].as_py() != k[0] for c, k in zip(group, key, strict=True)):
                    yield subtree(pa.Table.from_batches(held))
                    held = []
                if len(change):
                    yield subtree(pa.Table.from_batches([*held, part.slice(0, change[-1])]))
                    held = [part.slice(change[-1])]
                else:
                    held.append(part)
        if held:
            yield subtree(pa.Table.from_batches(held))

    return stretches.repartition(*group).sortWithinPartitions(*group).mapInArrow(grow, "u long, v long, mask long").where("mask <> 0")


def _suffixes_of(stretches: DataFrame, words: int) -> DataFrame:
    """A row for each window of each stretch, which then is a stretch of one window."""

    def unrolled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in (batch.slice(k, 64) for k in range(0, batch.num_rows, 64)):
                rows = [(r["g"], r["u"], r["v"], r["m"], k, 1, b" ".join(w[k : k + words])) for r in part.to_pylist() for w in [r["text"].split(b" ")] for k in range(r["n"])]
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=["g", "u", "v", "m", "k", "n", "text"])

    return stretches.mapInArrow(unrolled, STRETCH)


def _subtrees(stretches: DataFrame, words: int, prefix: int, largest: int) -> DataFrame:
    """(u, v, mask) of all stretches: by the subtree of their prefix, or, where that is too large, of longer prefixes."""
    out = _grown(stretches.where(F.col("m") <= largest), ["g"], words)
    far = stretches.where(F.col("m") > largest)
    if far.isEmpty():
        return out
    every = stored(_suffixes_of(far, words), "windows")
    left, length = every, prefix
    while True:
        length = min(2 * length, words)
        head = F.sha2(F.substring_index(F.col("text").cast("string"), " ", length), 256)
        named = left.drop("m").withColumn("p", F.substring(head, 1, 32))
        sizes = stored(named.groupBy("g", "p").agg(F.count("*").alias("m")).where("m > 1"), "sizes")
        named = stored(named.join(sizes, ["g", "p"]), "windows")
        drop_stored(sizes)
        if left is every:
            drop_stored(every)
        if length == words:  # the prefix is the whole window: a node with m leaves
            return out.union(named.select("u", "v", F.expr("shiftleft(1L, k)").alias("mask")))
        out = out.union(_grown(named.where(F.col("m") <= largest), ["g", "p"], words))
        left = named.where(F.col("m") > largest).drop("p")
        if left.isEmpty():
            return out


def _sifted(every: DataFrame, again: DataFrame) -> DataFrame:
    """SUFFIX: the suffixes whose prefix may be among those found again (g)."""
    sent = every.sparkSession.sparkContext.broadcast(Sieve.of(again))

    def sift(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = np.asarray(batch.column(2).value_lengths()).astype(np.int64)
            flat = [batch.column(k).flatten() for k in range(2, 7)]
            hit = np.flatnonzero(sent.value.passes(flat[0].to_numpy()))
            row = np.repeat(np.arange(batch.num_rows), n)[hit]
            yield pa.RecordBatch.from_arrays([*(batch.column(k).take(pa.array(row)) for k in (0, 1)), *(c.take(pa.array(hit)) for c in flat)], names=["doc_id", "th", "g", "u", "v", "s", "n"])

    return every.select("doc_id", "th", "g", "u", "v", "s", "n").mapInArrow(sift, SUFFIX)


def _found(docs: DataFrame, words: int, prefix: int, largest: int) -> tuple[DataFrame, DataFrame]:
    """All rows of scanned(), and for each document with repeated windows: (doc_id, th, cuts)."""
    spark = docs.sparkSession
    every = stored(scanned(docs, words, prefix), "suffixes")
    again = stored(every.select(F.explode("g").alias("g")).groupBy("g").agg(F.count("*").alias("c")).where("c > 1").select("g"), "again")
    # Both sides of this join are read as they are, so adaptive execution can split a prefix that a third of all rows share.
    kept = stored(_sifted(every, again).join(again, "g"), "kept")
    drop_stored(again)
    release(spark)
    leaves = stored(kept.groupBy("g", "u", "v").agg(F.count("*").alias("c"), F.min(F.struct("doc_id", "th", "s", "n")).alias("rep")), "leaves")
    open_ = leaves.groupBy("g").agg(F.count("*").alias("m"), F.min("c").alias("least")).where("m > 1 and least = 1").select("g", "m")
    stretches = stored(_stretches(docs, leaves.join(open_, "g"), words), "stretches")
    release(spark)
    found = _subtrees(stretches, words, prefix, largest)
    deep = stored(found.groupBy("u", "v").agg(F.bit_or("mask").alias("mask")), "deep")
    drop_stored(found)
    settled = leaves.where("c > 1").select("u", "v", F.expr("shiftleft(1L, rep.n) - 1").alias("mask"))
    single = leaves.where("c = 1").select("u", "v").join(deep, ["u", "v"])
    masks = stored(settled.union(single.select("u", "v", "mask")), "masks")
    cuts = stored(kept.select("doc_id", "th", "u", "v", "s").join(masks, ["u", "v"]).groupBy("doc_id", "th").agg(F.collect_set(F.struct("s", "mask")).alias("cuts")), "cuts")
    for done in (kept, leaves, deep, masks):
        drop_stored(done)
    release(spark)
    return every, cuts


def cut_texts(docs: DataFrame, words: int = WINDOW, prefix: int = PREFIX, id_col: str = "doc_id", text_col: str = "text", largest: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(doc_id, th, named, n_words, digest) of every document, and (doc_id, th, n_removed, kept) of those that lose words. th is
    the crc32 of the text; a document that is not named has its text's hash for an id."""
    if prefix >= words:
        raise ValueError("the prefix must be shorter than a window")
    if words - prefix + 1 > MOST_WINDOWS:
        raise ValueError(f"a stretch would have over {MOST_WINDOWS} windows: take a prefix of {words - MOST_WINDOWS + 1} words or more")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    source = docs.select(key_of(F.col(id_col), text).alias("doc_id"), F.crc32(F.encode(text, "utf-8")).alias("th"), F.col(id_col).isNotNull().alias("named"), text.alias("text"))
    every, cuts = _found(source, words, prefix, LARGEST if largest is None else largest)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for doc_id, th, t, own in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                tokens = t.encode().split()  # bytes.split() parts at the six ASCII white spaces only
                edge = np.zeros(len(tokens) + 1, np.int32)
                for c in own:
                    at = c["s"] + np.flatnonzero((c["mask"] >> np.arange(MOST_WINDOWS)) & 1)
                    np.add.at(edge, at, 1)
                    np.add.at(edge, at + words, -1)
                gone = np.cumsum(edge[:-1]) > 0
                out.append((doc_id, th, int(gone.sum()), b" ".join(tokens[k] for k in np.flatnonzero(~gone)).decode()))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out, strict=True)], names=["doc_id", "th", "n_removed", "kept"])

    held = texts_of(source, cuts, ["th", "cuts"]).where(F.crc32(F.encode("text", "utf-8")) == F.col("th"))
    changed = held.select("doc_id", "th", "text", "cuts").mapInArrow(cut, "doc_id long, th long, n_removed long, kept string")
    return every.select("doc_id", "th", "named", "n_words", "digest"), changed


def deduplicate(docs: DataFrame, words: int = WINDOW, prefix: int = PREFIX, largest: int | None = None) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256) for each row."""
    every, changed = cut_texts(docs, words, prefix, largest=largest)
    less = changed.select("doc_id", "th", "n_removed", F.sha2("kept", 256).alias("kept_sha256")).dropDuplicates(["doc_id", "th"])
    out = every.join(less, ["doc_id", "th"], "left")
    return out.select(F.when(F.col("named"), F.col("doc_id")).alias("doc_id"), "n_words", F.coalesce("n_removed", F.lit(0).cast("long")).alias("n_removed"), F.coalesce("kept_sha256", "digest").alias("kept_sha256"))
