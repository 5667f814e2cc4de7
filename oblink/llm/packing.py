"""Best-fit packing of token sequences, with large-item matching.

Only lengths decide a packing, so it is planned on the histogram of piece lengths (at most `capacity` rows) with run
lengths: pieces above a third of the capacity fit at most twice in a bin and are paired greedily, the longest with the
longest that fits beside it; shorter pieces then go, from long to short, into the fullest bin that still holds them. The
plan says, for ranks of pieces of one length, which bins and offsets they get; pieces are ranked inside their length in
bins of a bounded number of rows, so a length that a third of all pieces share is no task of its own.

A document of more than `capacity` tokens is cut into full pieces; what is left over is its first piece. Defined
results: a null or empty text is the end token alone; rows without id and repeated rows are packed like others; an empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.encoding import default_path, encoder
from oblink.llm.kd_sharding import with_slots
from oblink.llm.shared import stored
from oblink.llm.token_counts import encode_texts, text_runs

CAPACITY, END = 1024, 2

PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end: int = END, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text", exact: bool = False) -> DataFrame:
    """A row for each piece of each document; with_ids adds the token ids themselves; `exact`: by the library alone."""
    path = path or default_path()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = encoder(path, exact)
        for batch in batches:
            for i, j, texts in text_runs(batch.column(1)):
                ids_of = batch.column(0).slice(i, j - i).to_pylist()
                out: list[tuple] = []
                for doc, ids in zip(ids_of, encode_texts(t, texts), strict=True):
                    all_ids = np.append(np.asarray(ids, "<u4"), np.uint32(end)).astype("<u4")
                    edges = [0, *range(len(all_ids) % capacity or capacity, len(all_ids) + 1, capacity)]
                    for k, (a, b) in enumerate(zip(edges, edges[1:], strict=False)):
                        raw = all_ids[a:b].tobytes()
                        out.append((doc, k, a, b - a, zlib.crc32(raw), raw))
                cols = list(zip(*out, strict=True))
                arrays = [pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=False)]
                names = ["doc_id", "piece", "start", "length", "ids_crc32"]
                if with_ids:
                    arrays.append(pa.array([np.frombuffer(x, "<u4").astype(np.int32) for x in cols[5]], pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(arrays, names=names)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(cut, PIECE + (", ids array<int>" if with_ids else ""))


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, list[int]]]:
    """Kinds of bins: how many, and the lengths in each."""
    left = {n: c for n, c in counts.items() if c > 0}
    third = capacity // 3
    kinds: dict[int, list[tuple[int, list[int]]]] = {}  # by gap
    gaps: list[int] = []

    def put(n: int, items: list[int]) -> None:
        gap = capacity - sum(items)
        if gap not in kinds:
            kinds[gap] = []
            insort(gaps, gap)
        kinds[gap].append((n, items))

    def take(gap: int) -> tuple[int, list[int]]:
        found = kinds[gap].pop()
        if not kinds[gap]:
            del kinds[gap]
            gaps.remove(gap)
        return found

    large = sorted(n for n in left if n > third)
    while large:
        n = large[-1]
        if not left[n]:
            large.pop()
            continue
        k = bisect_left(large, capacity - n + 1) - 1
        while k >= 0 and not left[large[k]]:
            large.pop(k)
            k -= 1
        partner = large[k] if k >= 0 else None
        if partner == n and left[n] == 1:
            partner = next((m for m in reversed(large[:k]) if left[m]), None)
        if partner is None:
            put(left[n], [n])
            left[n] = 0
        else:
            pairs = left[n] // 2 if partner == n else min(left[n], left[partner])
            put(pairs, [n, partner])
            left[n] -= pairs
            left[partner] -= pairs
    for n in sorted((n for n in left if n <= third), reverse=True):
        c = left[n]
        while c:
            at = bisect_left(gaps, n)
            if at == len(gaps):
                per = capacity // n
                if c >= per:
                    put(c // per, [n] * per)
                if c % per:
                    put(1, [n] * (c % per))
                break
            gap = gaps[at]
            bins, items = take(gap)
            per = gap // n
            full = min(bins, c // per)
            if full:
                put(full, items + [n] * per)
                c -= full * per
            if bins > full and c:  # fewer than a bin takes
                put(1, items + [n] * c)
                full, c = full + 1, 0
            if bins > full:
                put(bins - full, items)
    return [k for g in sorted(kinds) for k in kinds[g]]


def slots(kinds: list[tuple[int, list[int]]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, last rank, bin of the first rank, offset) for runs of pieces of one length; each next rank
    gets the next bin. As many rows as the kinds of bins have places: bounded by the capacity, not by the corpus."""
    out, bins, rank = [], 0, {}
    for n, items in kinds:
        offset = 0
        for x in items:
            r = rank.get(x, 0)
            out.append((x, r, r + n - 1, bins, offset))
            rank[x] = r + n
            offset += x
        bins += n
    return out


def pack(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end: int = END, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """pieces() with sequence_id and offset."""
    every = stored(pieces(docs, path, capacity, end, with_ids, id_col, text_col).withColumn("salt", F.monotonically_increasing_id()), "pieces")
    counts = {r[0]: r[1] for r in every.groupBy("length").count().collect()}  # a row for each length up to the capacity
    runs = every.sparkSession.createDataFrame(slots(plan(counts, capacity)), "_length long, _from long, _to long, _bin long, offset long")
    ranked = with_slots(every, "length", "_place", ["doc_id", "piece", "start", "ids_crc32"], sum(counts.values()))
    placed = ranked.join(F.broadcast(runs), (F.col("length") == F.col("_length")) & F.col("_place").between(F.col("_from"), F.col("_to")))
    return placed.select(*every.drop("salt").columns, (F.col("_bin") + F.col("_place") - F.col("_from")).alias("sequence_id"), "offset")
