"""Token ids as the tokenizers library gives them, by the faster of two encoders that are proven equal.

A byte-level BPE file may have its vocabulary as merge ranks beside it (same name, .tiktoken). The rank encoder gives the
library's ids if, which is looked at when a worker loads the file,

* the file has the plain byte-level settings, and every vocabulary entry has its id for its rank;
* ids rise along the list of merges, and the library's model turns every entry of the vocabulary back into itself. Then
  merges apply in the order of ids in both, and wherever two neighbours spell an entry they are the two that the list names
  for it: no other two are ever left in its place.

Both split texts by the same pattern; a test holds them together on every code point and on all given texts, and each task
holds one text in SPOT, picked by its bytes, against the library. Where any of this fails the library is used, with a warning.
"""

from __future__ import annotations

import base64
import json
import os
import warnings
import zlib
from functools import lru_cache

import numpy as np

#: One text of so many is encoded by the library too.
SPOT = 64

def default_path() -> str:
    from oblink import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


@lru_cache(maxsize=2)
def tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # Spark runs a task on each core already
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return t


def _letters() -> dict[str, int]:
    """The character that byte-level vocabularies write for each byte: itself where it can be seen, else the next one from 256 on."""
    seen = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in seen]
    return {chr(b): b for b in seen} | {chr(256 + k): b for k, b in enumerate(hidden)}


def _unlike(path: str, ranks: dict[bytes, int]) -> str:
    """Why the rank encoder may give other ids than the library; empty if it can't."""
    with open(path, encoding="utf-8") as f:
        own = json.load(f)
    model, before = own["model"], own["pre_tokenizer"] or {}
    plain = not own["normalizer"] and not own["post_processor"] and before.get("type") == "ByteLevel" and before.get("use_regex") and not before.get("add_prefix_space")
    plain = plain and model["type"] == "BPE" and not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges"))
    if not plain or any(x["lstrip"] or x["rstrip"] or x["single_word"] or x["normalized"] for x in own["added_tokens"]):
        return "its settings are not the plain byte-level ones"
    letters, added = _letters(), {x["content"] for x in own["added_tokens"]}
    vocabulary = {k: i for k, i in model["vocab"].items() if k not in added}
    if {bytes(letters[c] for c in k): i for k, i in vocabulary.items()} != ranks:
        return "the ranks are not its vocabulary"
    made = [vocabulary["".join(m if isinstance(m, list) else m.split(" "))] for m in model["merges"]]
    if any(b <= a for a, b in zip(made, made[1:], strict=False)):
        return "its ids don't rise along its merges"
    encode = tokenizer(path).model.tokenize
    if any([x.id for x in encode(k)] != [i] for k, i in vocabulary.items()):
        return "it has entries that its merges don't reach"
    return ""


class Encoder:
    def __init__(self, path: str, exact: bool = False):
        self.library, self.fast = tokenizer(path), None
        try:
            from oblink import _tokenizer_assets
            import tiktoken

            with open(path.removesuffix(".json") + ".tiktoken", "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        except (ImportError, OSError):
            return
        if exact or (why := _unlike(path, ranks)):
            if not exact:
                warnings.warn(f"{path} is used through the library: {why}", stacklevel=2)
            return
        special = {x.content: k for k, x in self.library.get_added_tokens_decoder().items()}
        self.named = set(special)
        self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)
        self.size = np.zeros(max([*ranks.values(), *special.values()]) + 1, np.int64)
        for word, k in [*ranks.items(), *((x.encode(), k) for x, k in special.items())]:
            self.size[k] = len(word)

    def _own(self, text: str) -> list[int]:
        return self.library.encode(text, add_special_tokens=False).ids

    def _quick(self, text: str) -> list[int]:
        try:
            return self.fast.encode(text, allowed_special=self.named)
        except (ValueError, RuntimeError):  # its pattern engine gives up on very long runs of white space
            return self._own(text)

    def ids(self, texts: list[str]) -> list[list[int]]:
        """The ids of each whole text."""
        if self.fast is not None:
            out = [self._quick(x) for x in texts]
            if all(self._own(x) == y for x, y in zip(texts, out, strict=True) if zlib.crc32(x.encode()) % SPOT == 0):
                return out
            warnings.warn("the rank encoder gave other ids than the library, which is used from here on", stacklevel=2)
            self.fast = None
        return [e.ids for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def with_starts(self, text: str) -> tuple[list[int], dict[int, int]]:
        """The ids, and for each character at which a token begins the first such token's place."""
        if self.fast is None:
            e = self.library.encode(text, add_special_tokens=False)
            return e.ids, {o[0]: k for k, o in reversed(list(enumerate(e.offsets)))}
        ids = self._quick(text)
        raw = np.frombuffer(text.encode(), np.uint8)
        begins = (raw & 0xC0) != 0x80
        at = np.concatenate([[0], np.cumsum(self.size[ids])[:-1]]) if ids else np.zeros(0, np.int64)
        own = np.flatnonzero(begins[at])  # tokens that begin inside a character are no boundary
        return ids, dict(zip((np.cumsum(begins) - 1)[at[own]].tolist(), own.tolist(), strict=True))


@lru_cache(maxsize=4)
def encoder(path: str, exact: bool = False) -> Encoder:
    return Encoder(path, exact)
