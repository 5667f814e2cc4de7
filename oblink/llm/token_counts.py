"""Token counts of whole texts; huge ones by overlap resynchronisation.

A text longer than `chunk` characters is encoded in chunks that overlap. In the overlap, two encodings are spliced at a
common token boundary that is proven stable: a place before ASCII white space and after what no rule calls white space. No piece of the byte-level pattern and no special token reaches over such a place, and no piece looks back, so both
encodings go on alike from there. If the overlap has no such common boundary it is doubled, up to the whole rest of the text.

Defined results: a null text is empty (0 bytes, 0 tokens); rows are counted one by one, so repeated rows repeat and a
null doc_id stays; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.encoding import Encoder, default_path, encoder

CHUNK, OVERLAP, BATCH_BYTES = 1 << 15, 1 << 9, 1 << 20


def stable(text: str, p: int) -> bool:
    return 0 < p < len(text) and text[p] in "\t\n\v\f\r " and not text[p - 1].isspace()


def encode_long(t: Encoder, text: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> np.ndarray:
    """The ids of the whole text. Each step keeps the tokens before the splice and goes on from there."""
    kept: list[np.ndarray] = []
    begin = 0  # a stable boundary, or the start
    while True:
        end, wide = min(len(text), begin + chunk), overlap
        ids, left = t.with_starts(text[begin:end])
        if end == len(text):
            return np.concatenate([*kept, np.array(ids, np.uint32)])
        while True:
            back, far = max(begin, end - wide), min(len(text), end + wide)
            _, right = t.with_starts(text[back:far])
            common = [p for o in right if back < (p := back + o) < end and p - begin in left and stable(text, p)]
            if common:
                p = common[len(common) // 2]
                kept.append(np.array(ids[: left[p - begin]], np.uint32))
                begin = p
                break
            if back == begin:  # no stable place in the whole chunk: a longer chunk
                chunk *= 2
                break
            wide *= 2


def encode_texts(t: Encoder, texts: list[str], chunk: int = CHUNK) -> list[np.ndarray | list[int]]:
    short = [k for k, x in enumerate(texts) if len(x) <= chunk]
    out: list = [None] * len(texts)
    for k, ids in zip(short, t.ids([texts[k] for k in short]), strict=True):
        out[k] = ids
    for k, x in enumerate(texts):
        if out[k] is None:
            out[k] = encode_long(t, x, chunk)
    return out


def text_runs(texts: pa.Array, most: int = BATCH_BYTES) -> Iterator[tuple[int, int, list[str]]]:
    """Parts of a string column of about `most` bytes; a null is an empty text."""
    size = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False))
    i = 0
    while i < len(texts):
        j = max(i + 1, int(np.searchsorted(size, (size[i - 1] if i else 0) + most, "right")))
        yield i, j, [x or "" for x in texts.slice(i, j - i).to_pylist()]
        i = j


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = 1024, id_col: str = "doc_id", text_col: str = "text", chunk: int = CHUNK, exact: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) for each row, by the tokenizer file at `path`; `exact`: by the library alone."""
    path = path or default_path()

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = encoder(path, exact)
        for batch in batches:
            for i, j, texts in text_runs(batch.column(1)):
                n = np.array([len(x) for x in encode_texts(t, texts, chunk)], np.int64)
                size = pc.fill_null(pc.binary_length(batch.column(1).slice(i, j - i)), 0).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), size, pa.array(n), pa.array(n > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(counted, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
