"""Benchmark decontamination with a distributed positional inverted index.

The index is sharded by document: a shard is one row that holds, for some whole documents, every term with the sorted
positions of its occurrences (postings), as packed integers, and the terms' bytes. Shards are a written table that knows
nothing of the query set: one pass over the texts serves term counts and every search, whatever the number of blocks that
a large query set is searched in. A search takes a query's terms from the rarest in the corpus on, and intersects their
posting lists after subtracting each term's place in the phrase. Words follow the rule of "alnum" of `words`, lower-cased
over A-Z; terms are found by hash and then compared by their bytes, so a hit is always one of equal words.

Defined results: a null text has no words; rows are judged one by one, so repeated rows (or ids) give repeated results
and a null doc_id stays; items without id, text or words match nothing; without documents or items the result is empty
or has no hits; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.shared import drop_stored, stored
from oblink.llm.words import Words, known_words, listed, numbers, same, slices, split_words

#: Bytes of query text that one broadcast may hold; a larger query set is searched in blocks of about this size.
QUERY_BLOCK_BYTES = 16 << 20

SHARD = "shard long, doc_ids array<bigint>, n_words array<int>, words binary, ends binary, first binary, positions binary"


@dataclass
class Phrases:
    """Distinct phrases as term numbers (padded with -1), and the items that each phrase belongs to."""

    vocabulary: Words  # distinct words in the order of their hashes; a term is a place in it
    terms: np.ndarray
    length: np.ndarray
    items: list[list[str]]


def terms_of(text: str | None) -> list[bytes]:
    raw = np.frombuffer((text or "").encode(), np.uint8)
    w = split_words(raw, np.array([0, len(raw)]), "alnum", True)
    low = raw.tobytes().lower() if raw.size else b""  # bytes.lower() changes A-Z only
    return [low[i:j] for i, j in zip(w.start, w.end, strict=True)]


def windows(items: Iterable[tuple[object, str | None]], words: int = 10) -> Phrases:
    """The windows of `words` consecutive words of each item; an item of fewer, but not none, is one window."""
    found: dict[tuple[bytes, ...], set[str]] = {}
    for item, text in items:
        if item is None:
            continue
        t = terms_of(text)
        for i in range(max(1, len(t) - words + 1) if t else 0):
            found.setdefault(tuple(t[i : i + words]), set()).add(str(item))
    known = sorted({w for p in found for w in p})
    known = [known[k] for k in np.argsort(listed(known).hash, kind="stable")]
    number = {w: i for i, w in enumerate(known)}
    terms = np.full((len(found), max(map(len, found), default=1)), -1, np.int32)
    for k, p in enumerate(found):
        terms[k, : len(p)] = [number[w] for w in p]
    return Phrases(listed(known), terms, np.array([len(p) for p in found], np.int32), [sorted(x) for x in found.values()])


def located(w: Words, known: Words) -> np.ndarray:
    """For each word of w: its place in known, whose words are in the order of their hashes, or -1."""
    out = np.full(len(w.hash), -1, np.int64)
    at = np.searchsorted(known.hash, w.hash)
    left = np.flatnonzero(at < len(known.hash))
    left = left[known.hash[at[left]] == w.hash[left]]
    while len(left):
        ok = same(w.data, w.start[left], w.end[left], known.data, known.start[at[left]], known.end[at[left]])
        out[left[ok]] = at[left[ok]]
        left = left[~ok]  # unlike words with one hash: the next one
        at[left] += 1
        left = left[at[left] < len(known.hash)]
        left = left[known.hash[at[left]] == w.hash[left]]
    return out


def packed(x: np.ndarray) -> bytes:
    """Rising or repeating integers in few bytes: differences, their bytes by place, compressed."""
    step = np.diff(x.astype(np.int32), prepend=np.int32(0))
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(step.view(np.uint8).reshape(-1, 4).T).tobytes())


def unpacked(raw: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), np.uint8).reshape(4, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).view(np.int32).reshape(-1), dtype=np.int32).astype(np.int64)


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Postings of all terms of whole documents, one row for each slice of about half a megabyte of text."""

    def shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seen = TaskContext.get().partitionId(), 0
        for batch in batches:
            for i, j, data, bounds in slices(batch.column(1)):
                w = split_words(data, bounds, "alnum", True)
                number = numbers(w)
                order = np.lexsort((number, w.hash))  # stable: positions stay sorted inside a term
                own = number[order]
                first = np.flatnonzero(np.r_[True, own[1:] != own[:-1]]) if len(own) else np.zeros(0, np.int64)
                word = order[first]
                raw = w.data.tobytes()
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([(part << 32) + seen]),
                        pa.array([batch.column(0).slice(i, j - i).to_pylist()], pa.list_(pa.int64())),
                        pa.array([w.counts().astype(np.int32)], pa.list_(pa.int32())),
                        pa.array([zstandard.ZstdCompressor(level=1).compress(b"".join(raw[a:b] for a, b in zip(w.start[word], w.end[word], strict=True)))], pa.binary()),
                        pa.array([packed(np.cumsum(w.end[word] - w.start[word]))], pa.binary()),
                        pa.array([packed(np.append(first, len(order)))], pa.binary()),
                        pa.array([packed(order)], pa.binary()),
                    ],
                    names=["shard", "doc_ids", "n_words", "words", "ends", "first", "positions"],
                )
                seen += 1

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(shards, SHARD)


def _dictionary(words: bytes, ends: bytes) -> Words:
    """The terms of a shard; they stand in the order of their hashes, which are made anew."""
    raw, end = zstandard.ZstdDecompressor().decompress(words), unpacked(ends)
    return known_words(np.frombuffer(raw, np.uint8), end)


def term_counts(index: DataFrame, vocabulary: Words) -> DataFrame:
    """Occurrences of each term of the vocabulary over all documents: (term, n)."""
    sent = index.sparkSession.sparkContext.broadcast(vocabulary)

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = sent.value
        most = np.zeros(len(known.hash), np.int64)
        for batch in batches:
            for words, ends, first in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                term = located(_dictionary(words, ends), known)
                have = np.flatnonzero(term >= 0)
                most[term[have]] += np.diff(unpacked(first))[have]  # a term is there once
        t = np.flatnonzero(most)
        yield pa.RecordBatch.from_arrays([pa.array(t.astype(np.int32)), pa.array(most[t])], names=["term", "n"])

    return index.select("words", "ends", "first").mapInArrow(counted, "term int, n long").groupBy("term").agg(F.sum("n").alias("n"))


class Shard:
    """Posting lists of the vocabulary's terms in one shard, as one sorted array of (term, position)."""

    def __init__(self, row: dict, known: Words):
        self.n_words = np.array(row["n_words"], np.int64)
        self.text_first = np.concatenate([[0], np.cumsum(self.n_words)])
        term, first = located(_dictionary(row["words"], row["ends"]), known), unpacked(row["first"])
        own = np.flatnonzero(term >= 0)
        own = own[np.argsort(term[own])]
        n = (first[1:] - first[:-1])[own] if len(own) else np.zeros(0, np.int64)
        took = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first[:-1][own], n)
        self.terms, self.first = term[own], np.append(0, np.cumsum(n))
        self.positions = unpacked(row["positions"])[took]
        self.keys = (np.repeat(self.terms, n) << 32) | self.positions

    def text_of(self, position: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.text_first, position, "right") - 1

    def lists(self, terms: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bounds of each term's list in self.positions; equal where the shard lacks the term."""
        if not len(self.terms):
            return np.zeros(len(terms), int), np.zeros(len(terms), int)
        at = np.searchsorted(self.terms, terms)
        at[at == len(self.terms)] = 0
        have = self.terms[at] == terms
        return np.where(have, self.first[at], 0), np.where(have, self.first[at + 1], 0)

    def holds(self, term: np.ndarray, position: np.ndarray) -> np.ndarray:
        want = (term.astype(np.int64) << 32) | position
        at = np.searchsorted(self.keys, want)
        at[at == len(self.keys)] = 0
        return self.keys[at] == want

    def phrases(self, terms: np.ndarray, length: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Occurrences (phrase, first position). order: each phrase's places from its rarest term on; the phrases stand in
        the order of their rarest terms, so only those whose rarest term is here are looked at."""
        rarest = terms[np.arange(len(terms)), order[:, 0]]
        low, high = np.searchsorted(rarest, self.terms), np.searchsorted(rarest, self.terms, "right")
        which = np.arange((high - low).sum()) - np.repeat(np.cumsum(high - low) - (high - low), high - low) + np.repeat(low, high - low)
        low, high = self.lists(rarest[which])
        n = high - low
        which = np.repeat(which, n)
        took = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low, n)
        start = self.positions[took] - order[which, 0]
        ok = start >= 0
        which, start = which[ok], start[ok]
        for step in range(1, order.shape[1]):
            if not len(which):
                break
            place = order[which, step]
            ok = (place < 0) | self.holds(terms[which, place], start + place)
            which, start = which[ok], start[ok]
        ok = self.text_of(start) == self.text_of(start + length[which] - 1)
        return which[ok], start[ok]

    def near(self, terms: np.ndarray, within: int) -> list[int]:
        """Texts in which all these terms occur within `within` consecutive words."""
        low, high = self.lists(terms)
        if not len(terms) or (low == high).any():
            return []
        every = np.concatenate([self.positions[i:j] for i, j in zip(low, high, strict=True)])
        owner = np.repeat(np.arange(len(terms)), high - low)
        order = np.argsort(every, kind="stable")
        end, owner = every[order], owner[order]
        begin = end
        for k in range(len(terms)):  # the last place of each term up to each position; the least of them opens the span
            begin = np.minimum(begin, np.maximum.accumulate(np.where(owner == k, end, -1)))
        ok = (begin >= 0) & (end - begin < within)
        begin, end = self.text_of(begin[ok]), self.text_of(end[ok])
        return np.unique(begin[begin == end]).tolist()


def rarest_first(phrases: Phrases, counts: dict[int, int]) -> np.ndarray:
    """Each phrase's places in order of its terms' counts in the corpus; -1 after the last."""
    n = np.array([counts.get(t, 0) for t in range(len(phrases.vocabulary.hash))] + [np.iinfo(np.int64).max], np.int64)
    weight = n[phrases.terms]  # the padding, -1, is the last and heaviest
    order = np.argsort(weight, axis=1, kind="stable").astype(np.int32)
    return np.where(np.arange(order.shape[1]) < phrases.length[:, None], order, -1)


def search(index: DataFrame, phrases: Phrases, counts: dict[int, int]) -> DataFrame:
    """For each document: (shard, place, doc_id, n_words, items, hit): the items with a phrase in it, and the places of
    all words inside any occurrence."""
    order = rarest_first(phrases, counts)
    by = np.argsort(phrases.terms[np.arange(len(order)), order[:, 0]], kind="stable") if len(order) else np.zeros(0, int)
    sent = index.sparkSession.sparkContext.broadcast((phrases.vocabulary, phrases.terms[by], phrases.length[by], [phrases.items[k] for k in by], order[by]))

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, terms, length, items, order = sent.value
        for batch in batches:
            for row in batch.to_pylist():
                s = Shard(row, known)
                n_words = s.n_words
                found: list[list[str]] = [[] for _ in n_words]
                hit: list[np.ndarray | None] = [None] * len(n_words)
                which, start = s.phrases(terms, length, order) if len(terms) else (np.zeros(0, int), np.zeros(0, int))
                text = s.text_of(start)
                by = np.argsort(text, kind="stable")
                for own in np.split(by, np.flatnonzero(np.diff(text[by])) + 1) if len(by) else []:
                    t = int(text[own[0]])
                    found[t] = sorted({x for p in np.unique(which[own]) for x in items[p]})
                    edge = np.zeros(n_words[t] + 1, np.int32)
                    np.add.at(edge, start[own] - s.text_first[t], 1)
                    np.add.at(edge, start[own] - s.text_first[t] + length[which[own]], -1)
                    hit[t] = np.flatnonzero(np.cumsum(edge[:-1])).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.full(len(n_words), row["shard"], np.int64)),
                        pa.array(np.arange(len(n_words), dtype=np.int32)),
                        pa.array(row["doc_ids"], pa.int64()),
                        pa.array(n_words),
                        pa.array(found, pa.list_(pa.string())),
                        pa.array([x if x is not None else [] for x in hit], pa.list_(pa.int32())),
                    ],
                    names=["shard", "place", "doc_id", "n_words", "items", "hit"],
                )

    return index.mapInArrow(look, "shard long, place int, doc_id long, n_words long, items array<string>, hit array<int>")


def proximity(index: DataFrame, queries: dict[str, list[str]], within: int) -> DataFrame:
    """(doc_id, query) where all words of the query occur within `within` consecutive words of a document."""
    words = {k: {t for x in v for t in terms_of(x)} for k, v in queries.items()}
    known = sorted({w for v in words.values() for w in v})
    known = [known[k] for k in np.argsort(listed(known).hash, kind="stable")]
    number = {w: i for i, w in enumerate(known)}
    sent = index.sparkSession.sparkContext.broadcast((listed(known), {k: np.array([number[w] for w in sorted(v)], np.int64) for k, v in words.items()}))

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, queries = sent.value
        for batch in batches:
            for row in batch.to_pylist():
                s = Shard(row, known)
                got = [(row["doc_ids"][t], k) for k, v in queries.items() for t in s.near(v, within)]
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in got], pa.int64()), pa.array([x[1] for x in got], pa.string())], names=["doc_id", "query"])

    return index.mapInArrow(look, "doc_id long, query string")


def near_items(docs: DataFrame, items: DataFrame, within: int = 10, block: int = 10_000) -> DataFrame:
    """(doc_id, item_id) where an item's first, middle and last words occur within `within` consecutive words of a document: a
    weaker sign than a phrase. Items are searched in blocks, all in one index."""
    index, out = stored(build_index(docs), "index"), None
    every = items.where("item_id is not null").select(F.col("item_id").cast("string"), F.col("text").cast("string"))
    blocks = max(1, -(-every.count() // block))
    for k in range(blocks):
        own = every.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        words = {f"{i}|{n}": [t[0], t[len(t) // 2], t[-1]] for n, (i, x) in enumerate((r[0], r[1]) for r in own.toLocalIterator()) if (t := [w.decode() for w in terms_of(x)])}  # about `block` items
        one = stored(proximity(index, words, within).select("doc_id", F.regexp_extract("query", r"^(.*)\|\d+$", 1).alias("item_id")).distinct(), "near")
        out = one if out is None else out.union(one)
    drop_stored(index)
    return out.distinct()


def decontaminate(docs: DataFrame, items: DataFrame, words: int = 10, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = QUERY_BLOCK_BYTES) -> DataFrame:
    """For each document row: (doc_id, n_words, items, hit) as search() gives them, over all items. A query set larger
    than block_bytes is searched in blocks, all in one index."""
    items = items.select(F.col("item_id"), F.col("text").cast("string").alias("text"))
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks, found = max(1, -(-total // block_bytes)), []
    index = stored(build_index(docs, id_col, text_col), "index")
    for k in range(blocks):
        own = items if blocks == 1 else items.where(F.pmod(F.xxhash64("text"), F.lit(blocks)) == k)
        phrases = windows(((r[0], r[1]) for r in own.toLocalIterator()), words)  # at most about block_bytes of text
        counts = {r[0]: r[1] for r in term_counts(index, phrases.vocabulary).collect()}  # a row for each term of the block
        found.append(stored(search(index, phrases, counts), "hits"))
    drop_stored(index)
    if blocks == 1:
        return found[0].select("doc_id", "n_words", "items", "hit")
    every = found[0]
    for more in found[1:]:
        every = every.unionByName(more)
    # A document's rows are as many as the blocks: nothing here grows with a popular item.
    return every.groupBy("shard", "place").agg(F.first("doc_id").alias("doc_id"), F.first("n_words").alias("n_words"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("hit")))).alias("hit")).drop("shard", "place")


def digest(found: DataFrame) -> DataFrame:
    return found.select(
        "doc_id",
        "n_words",
        F.size("hit").cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        (F.size("hit") > 0).alias("contaminated"),
    )
