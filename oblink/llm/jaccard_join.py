"""N-gram Jaccard join as an exact join of a metric space.

The Jaccard distance of a document to the one-shingle set {s} is 1 - 1/|A| if it holds s, and 1 otherwise: a document's
nearest pivots are its own shingles, and pivots that are documents would leave nearly all others at distance 1 (figures in
the README). So the pivots of the first level are shingles in one global order (rare before frequent), and the triangle
inequality's window of distance 1 - t around a region copies a document to its first |A| - ceil(t |A|) + 1 pivots; the
shorter of two linked documents holds their meeting pivot among even fewer, its first |A| - ceil(2 t / (1 + t) |A|) + 1.
A region goes on as runs of members whose sizes allow a link, and a member without any possible partner leaves it. Inside
the runs the join goes on with documents as pivots: each run's pivot is compared with its members, links are contracted,
runs with the same members become one, and those that still hold more than one component are looked at again, where the
members outside the largest component are compared with all. A parity bitmap of each set, of about twice as many bits as it
has shingles, bounds the distance from below, so that few pairs need their texts; those are decided on the words themselves.

Shingles and sets are known by hashes, which can only make the windows and bitmaps let through more, unless unlike
shingles of one document or unlike sets share one. That is looked for, by comparing words, and the job begins again with
another seed where it is found. The order comes from counts of all shingles, hashed into a table of fixed size: any order is
exact, a good one keeps frequent passages out of the windows. Defined results: documents without words, or without id,
link with nothing; rows that share a doc_id are one node; repeated rows are linked; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.components import components
from oblink.llm.shared import drop_stored, release, stored
from oblink.llm.sketch import added, blocks_of, texts_of
from oblink.llm.words import Words, mix, numbers, rolled, same, slices, split_words

WORDS, PERCENT, SEEDS = 5, 80, 5
COUNT_BITS, BLOCK, AT_ONCE, NEAREST = 22, 2048, 1 << 16, 2


class Collision(Exception):
    """Unlike shingles of a document, or unlike sets, have one hash under this seed."""


def shingled(w: Words, values: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """All shingles: hash over the words' values, text, first word, and number of words. A text of fewer words, but not
    none, is one shingle."""
    text, n = w.text_of(), w.counts()
    roll = rolled(values)
    whole = np.flatnonzero(text[: max(0, len(text) - words + 1)] == text[words - 1 :]) if len(text) >= words else np.zeros(0, np.int64)
    short = np.flatnonzero((n > 0) & (n < words))
    first = np.concatenate([whole, w.first[short]])
    size = np.concatenate([np.full(len(whole), words), n[short]])
    return roll.span(first, first + size), np.concatenate([text[whole], short]), first, size


def shingle_sets(data: np.ndarray, bounds: np.ndarray, words: int, seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray, Words]:
    """(shingle hash, text) of all texts, distinct and sorted by text, then hash; the texts in which unlike shingles share
    a hash; and the words."""
    w = split_words(data, bounds, "space", True, seed)
    h, t, first, size = shingled(w, w.hash, words)
    order = np.lexsort((h, t))
    h, t = h[order], t[order]
    again = np.flatnonzero((h[1:] == h[:-1]) & (t[1:] == t[:-1])) + 1
    a, b = first[order[again - 1]], first[order[again]]
    unlike = size[order[again - 1]] != size[order[again]]
    for k in range(words if len(again) else 0):  # shingles that repeat in a text have all its full length
        unlike |= ~same(w.data, w.start[a + k], w.end[a + k], w.data, w.start[b + k], w.end[b + k])
    new = np.ones(len(h), bool)
    new[again] = False
    return h[new], t[new], np.unique(t[again[unlike]]), w


def fingerprints(h: np.ndarray, t: np.ndarray, n: int) -> np.ndarray:
    """Two 64-bit names of each text's set (0 for an empty one), of a cryptographic digest of its shingles' hashes."""
    out = np.zeros((n, 2), np.int64)
    first = np.flatnonzero(np.r_[True, t[1:] != t[:-1]]) if len(t) else np.zeros(0, np.int64)
    raw = h.tobytes()
    for a, b in zip(first.tolist(), [*first[1:].tolist(), len(t)], strict=False):
        out[t[a]] = np.frombuffer(hashlib.blake2b(raw[8 * a : 8 * b], digest_size=16).digest(), np.int64)
    return out


def bitmaps(h: np.ndarray, t: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Parity bitmaps of all texts as 64-bit words, one after the other, and their bounds. The bits of each are a power
    of two, so the longer of two can be folded to the length of the other."""
    words = np.maximum(8, 1 << np.ceil(np.log2(np.maximum(2 * size, 1) / 64)).clip(0).astype(np.int64))
    bounds = np.concatenate([[0], np.cumsum(words)])
    bit = bounds[t] * 64 + (h & (words[t] * 64 - 1).astype(np.uint64)).astype(np.int64)
    parity = (np.bincount(bit, minlength=bounds[-1] * 64) & 1).astype(np.uint8)
    return np.packbits(parity).view(">u8").astype(np.uint64), bounds


def apart(maps_a: np.ndarray, at_a: np.ndarray, words_a: np.ndarray, maps_b: np.ndarray, at_b: np.ndarray, words_b: np.ndarray) -> np.ndarray:
    """For each pair of bitmaps, by first word and number of words: bits that differ, a lower bound of the shingles that do."""
    out = np.zeros(len(at_a), np.int64)
    kind = words_a * (1 << 32) + words_b
    for k in np.unique(kind):
        own = np.flatnonzero(kind == k)
        x, y = int(k >> 32), int(k & 0xFFFFFFFF)
        least = min(x, y)
        for part in np.array_split(own, -(-len(own) * max(x, y) // (1 << 20)) or 1):
            a = maps_a[at_a[part][:, None] + np.arange(x)].reshape(len(part), -1, least)
            b = maps_b[at_b[part][:, None] + np.arange(y)].reshape(len(part), -1, least)
            differ = np.bitwise_xor.reduce(a, axis=1) ^ np.bitwise_xor.reduce(b, axis=1)
            out[part] = np.bitwise_count(differ).sum(axis=1, dtype=np.int64)
    return out


def _maps(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Words, first words and numbers of words of a column of bitmaps."""
    n = np.asarray(column.value_lengths()).astype(np.int64)
    return column.flatten().to_numpy().view(np.uint64), np.cumsum(n) - n, n


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))


SUMMARY = "doc_id long, n_shingles long, set long, set2 long, seq binary, collided boolean, bitmap array<bigint>, part int, block binary"


def summaries(texts: DataFrame, words: int, seed: int) -> DataFrame:
    """A row for each document, and rows (part, block) that hold the counts of hashed shingles. seq: a digest of the words in
    their order."""

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << COUNT_BITS, np.int32)
        for batch in batches:
            for i, j, data, bounds in slices(batch.column(1)):
                h, t, bad, w = shingle_sets(data, bounds, words, seed)
                n, ids = j - i, batch.column(0).slice(i, j - i)
                place, times = np.unique(h >> np.uint64(64 - COUNT_BITS), return_counts=True)
                total[place.astype(np.int64)] += times.astype(np.int32)
                size = np.bincount(t, minlength=n)
                maps, at = bitmaps(h, t, size)
                none = (size == 0) | ids.is_null().to_numpy(zero_copy_only=False)
                name, raw = fingerprints(h, t, n), w.data.tobytes()
                seq = [hashlib.blake2b(b" ".join(raw[a:b].split()), digest_size=16).digest() for a, b in zip(bounds.tolist(), bounds[1:].tolist(), strict=False)]
                yield pa.RecordBatch.from_arrays(
                    [
                        ids,
                        pa.array(size),
                        pa.array(np.ascontiguousarray(name[:, 0]), mask=none),
                        pa.array(np.ascontiguousarray(name[:, 1])),
                        pa.array(seq, pa.binary()),
                        pa.array(np.isin(np.arange(n), bad)),
                        pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(maps.view(np.int64))),
                        pa.nulls(n, pa.int32()),
                        pa.nulls(n, pa.binary()),
                    ],
                    names=[x.split()[0] for x in SUMMARY.split(", ")],
                )
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.bool_(), pa.list_(pa.int64()), pa.int32(), pa.binary())
        shape = pa.schema(list(zip((x.split()[0] for x in SUMMARY.split(", ")), kinds, strict=True)))
        for part, block in blocks_of(total):
            yield pa.RecordBatch.from_pylist([{"part": part, "block": block}], shape)

    return texts.mapInArrow(summed, SUMMARY)


def levels(counts: np.ndarray) -> np.ndarray:
    """0 for shingles whose count could be chance in a table so full, else how often it doubles that bound."""
    mean = counts.mean()
    bound = mean + 6 * np.sqrt(mean) + 8
    over = np.maximum((counts - mean) / (bound - mean), 1)
    return np.where(counts <= bound, 0, 1 + np.floor(np.log2(over))).astype(np.uint8)


def postings(texts: DataFrame, words: int, percent: int, level: np.ndarray, seed: int) -> DataFrame:
    """(shingle, n, first, set) for each document and each shingle of its window. first: it is also among the fewer ones in which
    the shorter of two linked documents holds a common one."""
    sent = texts.sparkSession.sparkContext.broadcast(level)

    def posted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, data, bounds in slices(batch.column(1)):
                h, t, _, _ = shingle_sets(data, bounds, words, seed)
                names = np.ascontiguousarray(fingerprints(h, t, j - i)[:, 0])
                once = np.zeros(j - i, bool)
                once[np.unique(names, return_index=True)[1]] = True
                keep = once[t]
                h, t = h[keep], t[keep]
                order = np.lexsort((h, sent.value[(h >> np.uint64(64 - COUNT_BITS)).astype(np.int64)], t))
                h = h[order]
                size = np.bincount(t, minlength=j - i)
                rank = np.arange(len(t)) - np.searchsorted(t, t)
                took = rank < (size - -(-size * percent // 100) + 1)[t]
                first = rank < (size - -(-size * 2 * percent // (100 + percent)) + 1)[t]
                t = t[took]
                yield pa.RecordBatch.from_arrays([pa.array(h[took].view(np.int64)), pa.array(size[t].astype(np.int32)), pa.array(first[took]), pa.array(names[t])], names=["shingle", "n", "first", "set"])

    return texts.where("doc_id is not null").mapInArrow(posted, "shingle long, n int, first boolean, set long")


def regions(posted: DataFrame, percent: int) -> DataFrame:
    """(region, pivot, set) for the members of each run of two or more. Rows stream through by size: nothing but the last
    row of a batch is held, whatever the size of a region."""

    def streamed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None  # the last row, and what came before it
        before, pivot = -1, None  # size of the last `first` member of its shingle before it, and pivot and size of the last kept one

        def run(h: np.ndarray, n: np.ndarray, first: np.ndarray, s: np.ndarray, ends: bool) -> pa.RecordBatch:
            """All rows if nothing follows, else all but the last one."""
            nonlocal held, before, pivot
            new = np.r_[True, (h[1:] != h[:-1]) | (s[1:] != s[:-1])]  # a set's copies stand together
            h, n, first, s = h[new], n[new], first[new], s[new]
            start = np.r_[True, h[1:] != h[:-1]]
            group = np.maximum.accumulate(np.where(start, np.arange(len(h)), 0))
            last = np.r_[-1, np.maximum.accumulate(np.where(first, np.arange(len(h)), -1))[:-1]]
            prev = np.where(last >= group, n[np.maximum(last, 0)], np.where(group == 0, before, -1))
            after = np.r_[np.where(start[1:], 1 << 40, n[1:]), 1 << 40]
            keep = (100 * prev >= percent * n) | (first & (100 * n >= percent * after))
            most = len(h) if ends else len(h) - 1
            at = np.flatnonzero(keep[:most])
            gh, gn, gs = h[at], n[at], s[at]
            opens = np.r_[True, (gh[1:] != gh[:-1]) | (100 * gn[:-1] < percent * gn[1:])] if len(at) else np.zeros(0, bool)
            if len(at) and pivot is not None and pivot[0] == gh[0] and 100 * pivot[1] >= percent * gn[0]:
                opens[0] = False
            begin = np.maximum.accumulate(np.where(opens, np.arange(len(at)), -1))
            own = np.where(begin >= 0, gs[np.maximum(begin, 0)], pivot[2] if pivot is not None else 0)
            if len(at):
                pivot = (gh[-1], gn[-1], own[-1])
            if not ends:
                held, before = (h[-1:], n[-1:], first[-1:], s[-1:]), prev[-1]
            region = mix(gh.view(np.uint64) ^ mix(own.view(np.uint64))).view(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(region), pa.array(own), pa.array(gs)], names=["region", "pivot", "set"])

        for batch in batches:
            cols = [batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.int64), batch.column(2).to_numpy(zero_copy_only=False), batch.column(3).to_numpy()]
            if len(cols[0]):
                yield run(*(cols if held is None else [np.concatenate(x) for x in zip(held, cols, strict=True)]), False)
        if held is not None:
            yield run(*held, True)

    dealt = posted.repartition("shingle").sortWithinPartitions("shingle", "n", "set")
    return dealt.mapInArrow(streamed, "region long, pivot long, set long")


def _may_link(pairs: DataFrame, percent: int) -> DataFrame:
    """(a, b, ra, rb) without the pairs whose sizes or bitmaps prove that too many shingles differ."""

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            na, nb = (batch.column(k).to_numpy() for k in (4, 5))
            ok = np.flatnonzero(np.abs(na - nb) * (100 + percent) <= (na + nb) * (100 - percent))
            ma, ia, wa = _maps(batch.column(6))
            mb, ib, wb = _maps(batch.column(7))
            d = apart(ma, ia[ok], wa[ok], mb, ib[ok], wb[ok])
            yield batch.select(["a", "b", "ra", "rb"]).take(pa.array(ok[d * (100 + percent) <= (na + nb)[ok] * (100 - percent)]))

    return pairs.select("a", "b", "ra", "rb", "na", "nb", "ma", "mb").mapInArrow(bounded, "a long, b long, ra long, rb long")


def _held(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    return stored(texts_of(texts, pairs.select(F.col("ra").alias("doc_id")).union(pairs.select("rb")).distinct()), "texts")


def decided(pairs: DataFrame, texts: DataFrame, words: int, percent: int, seed: int) -> DataFrame:
    """The pairs (a, b: sets; ra, rb: documents that hold them) that link, as edges (u, v) between documents."""

    def compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = (batch.column(k).to_numpy() for k in (0, 1))
            hit = np.zeros(batch.num_rows, bool)
            done = 0
            for i, j, data, bounds in slices(pa.array([x for pair in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), strict=True) for x in pair], pa.large_string())):
                # Texts of a pair are neighbours; a slice may end between them, so whole pairs are taken up again.
                if (j - i) % 2 or i % 2:
                    break
                hit[i // 2 : j // 2] = _similar(data, bounds, a[i // 2 : j // 2], b[i // 2 : j // 2], words, percent, seed)
                done = j // 2
            for k in range(done, batch.num_rows):
                raw = [batch.column(c)[k].as_py().encode() for c in (4, 5)]
                hit[k] = _similar(np.frombuffer(raw[0] + raw[1], np.uint8), np.array([0, len(raw[0]), len(raw[0]) + len(raw[1])]), a[k : k + 1], b[k : k + 1], words, percent, seed)[0]
            yield pa.RecordBatch.from_arrays([batch.column(2).filter(pa.array(hit)), batch.column(3).filter(pa.array(hit))], names=["u", "v"])

    left, right = (texts.select(F.col("doc_id").alias(f"r{c}"), F.col("text").alias(f"t{c}")) for c in "ab")
    whole = pairs.join(left, "ra").join(right, "rb").select("a", "b", "ra", "rb", "ta", "tb")
    return whole.mapInArrow(compared, "u long, v long")


def _similar(data: np.ndarray, bounds: np.ndarray, a: np.ndarray, b: np.ndarray, words: int, percent: int, seed: int) -> np.ndarray:
    """Whether texts 2k and 2k + 1 have the sets named a[k] and b[k] and link, by their words."""
    named, t, _, w = shingle_sets(data, bounds, words, seed)
    n = len(bounds) - 1
    names = fingerprints(named, t, n)[:, 0]
    number = numbers(w)
    h, t, first, size = shingled(w, number.astype(np.uint64), words)
    padded = np.append(number, np.full(words, -1))
    # Shingles in the order of their hashes and then their words: equal ones of a pair are neighbours, copies in one text too.
    parts = [np.where(k < size, padded[first + k], -1) for k in range(words)]
    order = np.lexsort((t, *parts, h, t // 2))
    h, t, parts = h[order], t[order], [p[order] for p in parts]
    like = (h[1:] == h[:-1]) & (t[1:] // 2 == t[:-1] // 2)
    for p in parts:
        like &= p[1:] == p[:-1]
    copy = np.r_[False, like & (t[1:] == t[:-1])]
    both = np.bincount(t[1:][like & (t[1:] != t[:-1])] // 2, minlength=n // 2)
    total = np.bincount(t[~copy] // 2, minlength=n // 2)
    union = total - both
    return (names[0::2] == a) & (names[1::2] == b) & (100 * both >= percent * union) & (union > 0)


def _pairs_inside(mixed: DataFrame, percent: int, nearest: int | None) -> DataFrame:
    """(a, b, ra, rb, region): pairs of different components inside regions that the bitmaps don't rule out; with
    `nearest`, only each member's nearest ones, and the region where it has more. Members outside the largest component,
    on the left, meet all, on the right; a region above BLOCK is dealt out as pairs of blocks."""
    both = F.array(F.struct(F.lit(0).cast("long").alias("i"), F.lit(0).cast("long").alias("j"), F.col("minor").alias("l"), F.lit(True).alias("r")))
    each = F.concat(
        F.when(F.col("minor"), F.transform(F.sequence(F.lit(0).cast("long"), F.col("nr") - 1), lambda j: F.struct(F.pmod(F.xxhash64("rep"), "nl").alias("i"), j.alias("j"), F.lit(True).alias("l"), F.lit(False).alias("r")))).otherwise(F.array()),
        F.transform(F.sequence(F.lit(0).cast("long"), F.col("nl") - 1), lambda i: F.struct(i.alias("i"), F.pmod(F.xxhash64("rep", F.lit(3)), "nr").alias("j"), F.lit(False).alias("l"), F.lit(True).alias("r"))),
    )
    m = mixed.withColumn("task", F.explode(F.when((F.col("nl") == 1) & (F.col("nr") == 1), both).otherwise(each)))
    m = m.select("region", "task.i", "task.j", "task.l", "task.r", "minor", "set", "rep", "component", "n_shingles", "bitmap")

    def inside(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for whole in batches:
            for batch in (whole.slice(k, 2048) for k in range(0, whole.num_rows, 2048)):
                key = [batch.column(k).to_numpy() for k in range(3)]
                change = np.flatnonzero((key[0][1:] != key[0][:-1]) | (key[1][1:] != key[1][:-1]) | (key[2][1:] != key[2][:-1])) + 1
                if held and any(held[-1].column(k)[-1].as_py() != key[k][0] for k in range(3)):
                    yield from _of_groups(pa.Table.from_batches(held), percent, nearest)
                    held = []
                if len(change):
                    yield from _of_groups(pa.Table.from_batches([*held, batch.slice(0, change[-1])]), percent, nearest)
                    held = [batch.slice(change[-1])]
                else:
                    held.append(batch)
        if held:
            yield from _of_groups(pa.Table.from_batches(held), percent, nearest)

    ordered = m.repartition("region", "i", "j").sortWithinPartitions("region", "i", "j")
    return ordered.mapInArrow(inside, "a long, b long, ra long, rb long, region long")


def _of_groups(table: pa.Table, percent: int, nearest: int | None) -> Iterator[pa.RecordBatch]:
    cols = {c: table.column(c).to_numpy() for c in ("region", "i", "j", "l", "r", "minor", "set", "rep", "component", "n_shingles")}
    maps, at_map, n_map = _maps(table.column("bitmap").combine_chunks())
    edge = np.flatnonzero(np.r_[True, (cols["region"][1:] != cols["region"][:-1]) | (cols["i"][1:] != cols["i"][:-1]) | (cols["j"][1:] != cols["j"][:-1]), True])
    out: list[tuple[np.ndarray, np.ndarray]] = []
    for x, y in zip(edge, edge[1:], strict=False):
        n, comp, minor, rep = cols["n_shingles"][x:y], cols["component"][x:y], cols["minor"][x:y], cols["rep"][x:y]
        left, right = np.flatnonzero(cols["l"][x:y]), np.flatnonzero(cols["r"][x:y])
        pairs, far = [np.zeros((2, 0), np.int64)], [np.zeros(0, np.int64)]
        for rows in np.array_split(left, -(-len(left) * len(right) // AT_ONCE) or 1):
            total = n[rows][:, None] + n[right]
            # Two members outside the largest component meet twice, once on either side.
            open_ = (comp[rows][:, None] != comp[right]) & (~minor[right] | (rep[rows][:, None] < rep[right]))
            open_ &= np.abs(n[rows][:, None] - n[right]) * (100 + percent) <= total * (100 - percent)
            r, c = np.nonzero(open_)
            a, b = x + rows[r], x + right[c]
            d = apart(maps, at_map[a], n_map[a], maps, at_map[b], n_map[b])
            near = d * (100 + percent) <= total[r, c] * (100 - percent)
            pairs.append(np.stack([a[near], b[near]]))
            far.append(d[near])
        found = np.concatenate(pairs, axis=1)
        rest = np.zeros(found.shape[1], bool)
        if nearest and found.shape[1]:
            d = np.concatenate(far)
            ends, which = np.concatenate([found[0], found[1]]), np.tile(np.arange(len(d)), 2)
            order = np.lexsort((which, d[which], ends))
            rank = np.arange(len(order)) - np.searchsorted(ends[order], ends[order])
            kept = np.unique(which[order][rank < nearest])
            rest = np.full(len(kept), len(kept) < len(d))
            found = found[:, kept]
        out.append((found, rest))
        if sum(len(z[1]) for z in out) > AT_ONCE:
            yield _pair_batch(cols, out)
            out = []
    if out:
        yield _pair_batch(cols, out)


def _pair_batch(cols: dict[str, np.ndarray], out: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
    at, rest = np.concatenate([z[0] for z in out], axis=1), np.concatenate([z[1] for z in out])
    at = np.where(cols["set"][at[0]] > cols["set"][at[1]], at[::-1], at)
    named = [pa.array(cols[c][at[k]]) for c, k in (("set", 0), ("set", 1), ("rep", 0), ("rep", 1))]
    return pa.RecordBatch.from_arrays([*named, pa.array(cols["region"][at[0]], mask=~rest)], names=["a", "b", "ra", "rb", "region"])


def _mixed(members: DataFrame, nodes: DataFrame, groups: DataFrame) -> DataFrame:
    """Members, with component and bitmap, of the regions that hold more than one component. Of regions with the same
    members one is looked at."""
    named = members.join(groups.withColumnRenamed("id", "rep"), "rep", "left").select("region", "rep", F.coalesce("component", "rep").alias("component"))
    parts = named.groupBy("region", "component").agg(F.count("*").alias("n"), F.min("rep").alias("least"), F.sum(F.xxhash64("rep").cast("decimal(20,0)")).alias("h1"), F.bit_xor(F.xxhash64("rep", F.lit(1))).alias("h2"))
    large = parts.groupBy("region").agg(F.sum("n").alias("m"), F.max(F.struct("n", "component")).alias("big"), F.min("least").alias("least"), F.sum("h1").alias("h1"), F.bit_xor("h2").alias("h2")).where("m > big.n")
    once = large.groupBy("least", "m", "h1", "h2").agg(F.min("region").alias("region"), F.any_value("big").alias("big"))
    shape = once.select("region", F.col("big.component").alias("big"), F.ceil((F.col("m") - F.col("big.n")) / BLOCK).alias("nl"), F.ceil(F.col("m") / BLOCK).alias("nr"))
    kept = named.join(shape, "region").withColumn("minor", F.col("component") != F.col("big")).drop("big")
    return kept.join(nodes.select("rep", "set", "n_shingles", "bitmap"), "rep")


def _checked(rows: DataFrame, nodes: DataFrame, texts: DataFrame, words: int, seed: int) -> None:
    """Raises Collision where a hash stands for unlike shingles of one text or for unlike sets."""
    found = rows.agg(F.bool_or("collided").alias("bad")).union(nodes.agg(F.bool_or(F.col("other") != F.col("set2"))))
    if any(r["bad"] for r in found.collect()):  # two rows
        raise Collision
    orders = rows.where("set is not null").groupBy("set", "seq").agg(F.min("doc_id").alias("rb"))
    several = orders.groupBy("set").agg(F.min("rb").alias("ra"), F.count("*").alias("c")).where("c > 1")
    pairs = stored(orders.join(several, "set").where("ra <> rb").select(F.col("set").alias("a"), F.col("set").alias("b"), "ra", "rb").distinct(), "orders")
    n = pairs.count()
    if n and decided(pairs, _held(pairs, texts), words, 100, seed).distinct().count() < n:
        raise Collision
    drop_stored(pairs)


def _joined(docs: DataFrame, words: int, percent: int, seed: int, id_col: str, text_col: str) -> DataFrame:
    spark, texts = docs.sparkSession, _texts(docs, id_col, text_col)
    every = stored(summaries(texts, words, seed), "summaries")
    rows = every.where("part is null").select("doc_id", "n_shingles", "set", "set2", "seq", "collided", "bitmap")
    nodes = stored(rows.where("set is not null").groupBy("set").agg(F.min("doc_id").alias("rep"), F.any_value("n_shingles").alias("n_shingles"), F.any_value("bitmap").alias("bitmap"), F.min("set2").alias("set2"), F.max("set2").alias("other")), "nodes")
    level = levels(added(every.where("part is not null"), 1 << COUNT_BITS))
    _checked(rows, nodes, texts, words, seed)
    release(spark)
    found = stored(regions(postings(texts, words, percent, level, seed), percent), "regions")
    release(spark)

    star = found.where("pivot <> set").select(F.col("pivot").alias("a"), F.col("set").alias("b")).distinct()
    a, b = (nodes.select(F.col("set").alias(c), F.col("rep").alias(f"r{c}"), F.col("n_shingles").alias(f"n{c}"), F.col("bitmap").alias(f"m{c}")) for c in "ab")
    first = stored(_may_link(star.join(a, "a").join(b, "b"), percent), "pairs")
    held = _held(first, texts)
    links = stored(decided(first, held, words, percent, seed), "links")
    drop_stored(held)
    release(spark)

    groups = stored(components(links), "groups")
    members = stored(found.join(nodes.select("set", "rep"), "set").select("region", "rep"), "members")
    drop_stored(found)
    close = stored(_pairs_inside(_mixed(members, nodes, groups), percent, NEAREST), "pairs")
    release(spark)
    tried = first.select("ra", "rb").union(first.select("rb", "ra"))
    more = stored(close.select("a", "b", "ra", "rb").distinct().join(tried, ["ra", "rb"], "left_anti"), "pairs")
    done, final = [members, close, first, more], groups
    if not more.isEmpty():
        held = _held(more, texts)
        links = stored(links.union(decided(more, held, words, percent, seed)), "links")
        final = stored(components(links), "groups")
        done.append(held)
    # What is nearest links if anything does; all other pairs of regions that had more are looked at with components grown.
    many = stored(close.where("region is not null").select("region").distinct(), "regions")
    if not many.isEmpty():
        rest = _pairs_inside(_mixed(members.join(many, "region"), nodes, final), percent, None).select("a", "b", "ra", "rb").distinct()
        rest = stored(rest.join(tried.union(more.select("ra", "rb")).union(more.select("rb", "ra")), ["ra", "rb"], "left_anti"), "pairs")
        if not rest.isEmpty():
            held = _held(rest, texts)
            final = stored(components(links.union(stored(decided(rest, held, words, percent, seed), "links"))), "groups")
            done.append(held)
        done.append(rest)
    for x in done:
        drop_stored(x)
    release(spark)
    reps = rows.join(nodes.select("set", F.col("rep")), "set", "left").select("doc_id", "n_shingles", F.coalesce("rep", "doc_id").alias("rep"))
    return reps.join(final.withColumnRenamed("id", "rep"), "rep", "left").select("doc_id", "n_shingles", F.coalesce("component", "rep").alias("component_id"))


def join(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text", seeds: int = SEEDS) -> DataFrame:
    """(doc_id, n_shingles, component_id): documents link when 100 * |A and B| >= percent * |A or B|."""
    for seed in range(seeds):
        try:
            return _joined(docs, words, percent, seed, id_col, text_col)
        except Collision:
            continue
    raise Collision(f"unlike shingles or sets share a hash under each of {seeds} seeds")


def spread(docs: DataFrame, pivots: int, words: int = WORDS, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """What regions around documents would cost, for the README: one row with the documents that have words, those at distance 1 from
    all of so many pivots (a bounded sample, by a hash of the text), and the regions that the triangle inequality's window
    copies a document to, on average: those whose pivot is at most 2 (1 - percent / 100) farther than the nearest one."""
    texts = _texts(docs, id_col, text_col)
    some = texts.where("text <> ''").orderBy(F.xxhash64("text", F.lit(10)), "doc_id").limit(pivots).select("text").collect()  # the sample
    raw = [r[0].encode() for r in some]
    h, t, _, _ = shingle_sets(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]), words) if raw else (np.zeros(0, np.uint64), np.zeros(0, np.int64), None, None)
    order = np.argsort(h, kind="stable")
    sent = docs.sparkSession.sparkContext.broadcast((h[order], t[order], np.bincount(t, minlength=len(raw))))

    def measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, owner, size = sent.value
        for batch in batches:
            for i, j, data, bounds in slices(batch.column(1)):
                a, own, _, _ = shingle_sets(data, bounds, words)
                low, high = np.searchsorted(known, a), np.searchsorted(known, a, "right")
                n = high - low
                at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low, n)
                both = np.bincount(np.repeat(own, n) * len(size) + owner[at], minlength=(j - i) * len(size)).reshape(j - i, len(size))
                count = np.bincount(own, minlength=j - i)
                full = count > 0
                apart = 1 - both[full] / (count[full][:, None] + size - both[full])
                least = apart.min(axis=1) if len(size) else np.ones(int(full.sum()))
                visits = (apart <= least[:, None] + 2 * (1 - percent / 100)).sum(axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(least), pa.array(visits.astype(np.int64))], names=["least", "visits"])

    got = texts.mapInArrow(measured, "least double, visits long")
    return got.agg(F.count("*").alias("documents"), F.count_if(F.col("least") >= 1).alias("far_from_all"), F.round(F.avg("visits"), 2).alias("regions_each"))
