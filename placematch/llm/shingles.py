"""Words and word shingles of a text as 64-bit hashes, in numpy."""

from __future__ import annotations

import numpy as np
import xxhash

LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_MULTIPLY = np.uint64(0x9E3779B97F4A7C15)


class WordHashes(dict):
    """Hash of each word, remembered for a bounded number of words."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 150_000:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


_HASHES = WordHashes()


def clear_words() -> None:
    _HASHES.clear()



def words(text: str | None) -> list[bytes]:
    """Maximal runs of bytes other than space and U+0009 to U+000D, with A-Z in lower case."""
    return (text or "").encode().translate(LOWER).split()


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingles(ws: list[bytes], size: int) -> np.ndarray:
    """A hash for each run of `size` words, in order; fewer words are one run; no words, none."""
    n = len(ws)
    h = np.fromiter(map(_HASHES.__getitem__, ws), np.uint64, n)
    if n == 0:
        return h
    runs = min(size, n)
    out = np.full(n - runs + 1, runs, np.uint64)
    for i in range(runs):
        out = mix(out * _MULTIPLY + h[i : n - runs + 1 + i])
    return out


def shingles_of_all(texts: list[list[bytes]], size: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles of many texts of `size` words or more one after another, and where each text's begin (one more at the
    end): the same hashes as shingles(), with few numpy calls. Texts of fewer words have none here."""
    counts = np.fromiter(map(len, texts), np.int64, len(texts))
    h = np.fromiter((_HASHES[w] for ws in texts for w in ws), np.uint64, int(counts.sum()))
    each = np.maximum(counts - size + 1, 0)
    n = max(len(h) - size + 1, 0)
    out = np.full(n, size, np.uint64)
    for i in range(size):
        out = mix(out * _MULTIPLY + h[i : i + n])
    first = np.cumsum(counts) - counts
    at = np.repeat(first - (np.cumsum(each) - each), each) + np.arange(int(each.sum()))
    return out[at], np.r_[0, np.cumsum(each)]


_SPACE = np.isin(np.arange(256), [*range(9, 14), 32])
_BYTES = mix(np.arange(1, 1 + (1 << 16), dtype=np.uint64) * _MULTIPLY)  # by a byte's place in its word and its value


def _words_by_bytes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    data = np.frombuffer(b"\n".join([b"", *texts, b""]).translate(LOWER), np.uint8)
    space = _SPACE[data]
    inner = np.flatnonzero(~space)
    start = np.flatnonzero(~space[1:] & space[:-1]) + 1
    first = np.searchsorted(inner, start)
    length = np.diff(np.r_[first, len(inner)])
    place = (np.arange(len(inner)) - np.repeat(first, length)) << 8 | data[inner]
    value = _BYTES[place] if length.max(initial=0) <= 256 else mix((place + 1).astype(np.uint64) * _MULTIPLY)
    h = mix(np.add.reduceat(value, first)) if len(first) else value
    return h, np.diff(np.searchsorted(start, np.cumsum([1, *[len(t) + 1 for t in texts]])))


def shingles_of_texts(texts: list[bytes], size: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles of many texts as shingles_of_all() gives them, by other hashes: a word's is the sum of a number for each of
    its bytes and their places, so that numpy reads all bytes, some megabytes at a time, and no word is looked up."""
    chunk = np.cumsum([len(t) for t in texts], dtype=np.int64) >> 22
    cuts = np.flatnonzero(np.diff(chunk, prepend=-1)).tolist() + [len(texts)]
    done = [_words_by_bytes(texts[i:j]) for i, j in zip(cuts[:-1], cuts[1:], strict=True)] or [_words_by_bytes([])]
    h, counts = (np.concatenate(x) for x in zip(*done, strict=True))
    each = np.maximum(counts - size + 1, 0)
    n = max(len(h) - size + 1, 0)
    out = np.full(n, size, np.uint64)
    for i in range(size):
        out = mix(out * _MULTIPLY + h[i : i + n])
    begin = np.cumsum(counts) - counts
    at = np.repeat(begin - (np.cumsum(each) - each), each) + np.arange(int(each.sum()))
    return out[at], np.r_[0, np.cumsum(each)]


def shingle_set(text: str | None, size: int) -> np.ndarray:
    return np.unique(shingles(words(text), size))
