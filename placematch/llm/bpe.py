"""BPE encoding and decoding by a queue of merge ranks over a linked symbol list.

Texts are cut at white space, which no token of the vocabulary spans, and each distinct chunk is encoded once while a
bounded memo holds it. Encoding a chunk: normalise (NFC, lower case, character by character), cut by the vocabulary
file's pattern, map bytes to symbols, then pop merges by (rank, position) from a heap; an entry whose two symbols are
no longer the linked pair it was pushed for is stale and skipped. Decoding joins vocabulary strings as a tokenizer
without a decoder does, with a space between tokens.

Null texts are empty, and empty texts give no ids. Added special tokens in a text keep their own ids.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import json
import re
import struct
import unicodedata

import numpy as np
import regex
from pyspark.sql import DataFrame

from placematch.llm.common import WHITE, text_pass

MEMO = 250_000  # chunks in each of two generations; a full one becomes the old one
_SPLIT = re.compile(f"[{WHITE}]+")
_CONTROL = re.compile("[\x1c-\x1f]")


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: printable Latin-1 stays, others go from U+0100 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, more = [], 256
    for b in range(256):
        out.append(chr(b) if b in plain else chr(more))
        more += b not in plain
    return out


class MergeQueueBpe:
    """A vocabulary file of the tokenizers library with byte-level BPE and word ends."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.ids: dict[str, int] = dict(model["vocab"])
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.merges = {}
        for rank, (a, b) in enumerate(merges):
            self.merges.setdefault((self.ids[a], self.ids[b]), (rank, self.ids[a + b]))
        self.suffix = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.strings = [""] * (1 + max([*self.ids.values(), *self.special.values()]))
        for s, i in [*self.ids.items(), *self.special.items()]:
            self.strings[i] = s
        self.pattern = regex.compile(next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split"))
        symbols = byte_symbols()
        self.first = [self.ids[s] for s in symbols]
        self.last = [self.ids[s + self.suffix] for s in symbols]
        self.cut = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        self.memo: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def merge(self, word: bytes) -> list[int]:
        """Ids of one piece. left/right link the symbols that are still alive."""
        ids = [self.first[b] for b in word[:-1]] + [self.last[word[-1]]]
        n = len(ids)
        left, right = list(range(-1, n - 1)), [*range(1, n), -1]
        merges, queue = self.merges, []
        for i in range(n - 1):
            if found := merges.get((ids[i], ids[i + 1])):
                queue.append((found[0], i, ids[i], ids[i + 1], found[1]))
        heapq.heapify(queue)
        while queue:
            _, i, a, b, whole = heapq.heappop(queue)
            j = right[i]
            if ids[i] != a or j < 0 or ids[j] != b:
                continue  # stale: one of the two was merged meanwhile
            ids[i], ids[j] = whole, -1
            right[i] = k = right[j]
            if k >= 0:
                left[k] = i
                if found := merges.get((whole, ids[k])):
                    heapq.heappush(queue, (found[0], i, whole, ids[k], found[1]))
            if (h := left[i]) >= 0 and (found := merges.get((ids[h], whole))):
                heapq.heappush(queue, (found[0], h, ids[h], whole, found[1]))
        return [x for x in ids if x >= 0]

    def chunk(self, text: str) -> list[int]:
        if self.cut and "<" in text and (parts := self.cut.split(text))[1:]:
            return [i for k, p in enumerate(parts) for i in ([self.special[p]] if k % 2 else self.chunk(p))]
        if not text.isascii():
            text = unicodedata.normalize("NFC", text)
            text = "".join(c.lower() for c in text) if "Σ" in text else text.lower()
        else:
            text = text.lower()
        return [i for piece in self.pattern.findall(text) for i in self.merge(piece.encode())]

    def _packed(self, chunk: str) -> bytes:
        if (out := self.old.get(chunk)) is None:
            ids = self.chunk(chunk)
            out = struct.pack(f"<{len(ids)}I", *ids)
        if len(self.memo) >= MEMO:
            self.old, self.memo = self.memo, {}
        self.memo[chunk] = out
        return out

    def encode_bytes(self, text: str | None) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if not text:
            return b""
        chunks = _SPLIT.split(text) if _CONTROL.search(text) else text.split()
        get, miss = self.memo.get, self._packed
        return b"".join([get(c) or miss(c) for c in chunks])

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(self.encode_bytes(text), "<u4").tolist()

    def decode(self, ids: list[int]) -> str:
        return " ".join(map(self.strings.__getitem__, ids))


@functools.lru_cache(maxsize=4)
def load(path: str) -> MergeQueueBpe:
    return MergeQueueBpe(path)


def clear_bpe() -> None:
    load.cache_clear()


def encode(df: DataFrame, path: str, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(id, ids array<int>) of every whole text."""
    def make():
        bpe = load(path)
        return lambda b: {id_column: b[id_column], "ids": [bpe.encode(t) for t in b[text_column]]}

    return text_pass(df, [id_column, text_column], f"{id_column} {dict(df.dtypes)[id_column]}, ids array<int>", make, memo=("bpe", clear_bpe))


def decode(df: DataFrame, path: str, id_column: str = "doc_id", ids_column: str = "ids") -> DataFrame:
    """(id, text) of rows of ids; null ids are none."""
    def make():
        bpe = load(path)
        return lambda b: {id_column: b[id_column], "text": [bpe.decode(x or []) for x in b[ids_column]]}

    return text_pass(df, [id_column, ids_column], f"{id_column} {dict(df.dtypes)[id_column]}, text string", make, memo=("bpe", clear_bpe))


def round_trip_digest(df: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encode and decode in one pass, so that ids are not shipped."""
    def make():
        bpe = load(path)

        def work(b):
            out = {"doc_id": b["doc_id"], "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
            for text in b["text"]:
                raw = bpe.encode_bytes(text)
                out["n_tokens"].append(len(raw) // 4)
                out["ids_sha256"].append(hashlib.sha256(raw).hexdigest())
                out["decoded_sha256"].append(hashlib.sha256(bpe.decode(np.frombuffer(raw, "<u4").tolist()).encode()).hexdigest())
            return out

        return work

    return text_pass(df, ["doc_id", "text"], "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", make, memo=("bpe", clear_bpe))
