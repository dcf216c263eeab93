"""Vector bin packing of examples into training sequences by the dot-product heuristic.

A sequence (bin) has limits on tokens, segments and loss-bearing tokens at once. Of the examples that fit what is left
of an open sequence, the one whose demand vector has the largest dot product with the remaining capacity goes in, each
dimension as a share of its limit. When none fits and cutting is allowed, the longest example is cut to fill the
sequence to its last token. Whole sequences are cut off long examples first, where their text is read.

Examples are dealt to packing tasks by a hash of a number that each row has and packed in blocks of bounded size; what is
open at the end of a block goes on into the next, so a task leaves one part-filled sequence at most besides those that
hit the segment or loss limit. Null and empty texts have the end token only. Repeated rows are each packed.
"""

from __future__ import annotations

import functools
import os
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.llm.common import text_pass

AT_ONCE = 1_000_000  # bytes of text that are looked up at once; a longer text is looked up alone
BLOCK = 1024  # examples that a task packs at once
SEGMENTS = 512
_ODD = re.compile("[^\0-\u012f\u0132-\u024f]")  # beyond letters whose lower case is one letter and needs no context


class LibraryIds:
    """Ids by the tokenizers library, asked once for each distinct white-space chunk while a bounded memo holds it.

    Chunks are never cut out as Python strings: the bytes of many texts are one array, a chunk is known by its length
    and two 64-bit hashes from prefix sums, and ids of known chunks are gathered. Where it cannot change an id, letters
    are lower-cased (as the vocabulary's normaliser does) and a full stop or comma that ends a word is a chunk apart, so
    that more chunks are alike."""

    def __init__(self, path: str, memo: int = 1_500_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_file(path), memo
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        r = np.random.default_rng(29)
        self.values = r.integers(0, 2**63, (2, 256), np.uint64) * np.uint64(2) + np.uint64(1)
        self.base = r.integers(0, 2**62, 2, np.uint64) * np.uint64(4) + np.uint64(3)
        self.power = np.ones((2, 1), np.uint64)
        self.inverse = np.ones((2, 1), np.uint64)
        self.forget()
        self.dot, self.comma = self.plain("."), self.plain(",")

    def plain(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)

    def forget(self) -> None:
        self.keys = np.zeros(0, np.uint64)  # hashes of known chunks, sorted, and their numbers
        self.numbers = np.zeros(0, np.int64)
        self.check = np.zeros(1024, np.uint64)
        self.begin = np.zeros(1025, np.int64)  # of each known chunk's ids in self.ids
        self.ids = np.zeros(4096, np.uint32)

    def powers(self, n: int) -> None:
        """Powers of the bases and of their inverses modulo 2**64, up to n - 1."""
        if self.power.shape[1] < n:
            n = max(n, AT_ONCE + 1024)
            for i in (0, 1):
                inverse = np.uint64(pow(int(self.base[i]), -1, 2**64))
                fill = lambda x: np.cumprod(np.r_[np.uint64(1), np.full(n - 1, x, np.uint64)], dtype=np.uint64)
                if i == 0:
                    power, back = np.empty((2, n), np.uint64), np.empty((2, n), np.uint64)
                power[i], back[i] = fill(self.base[i]), fill(inverse)
            self.power, self.inverse = power, back

    def __call__(self, texts: list[str | None]) -> list[np.ndarray]:
        out: list[np.ndarray] = []
        group, held = [], 0
        for t in texts:
            raw = (t or "").encode() if not t or "|>" in t or _ODD.search(t) else t.lower().encode()
            if held + len(raw) > AT_ONCE and group:
                out += self._ids(group)
                group, held = [], 0
            group.append(raw)
            held += len(raw) + 1
        return out + (self._ids(group) if group else [])

    def _ids(self, texts: list[bytes]) -> list[np.ndarray]:
        raw = b"\n".join([b"", *texts, b""])
        x = np.frombuffer(raw, np.uint8)
        n = len(x)
        self.powers(n)
        white = (x == 32) | ((x >= 9) & (x <= 13))
        edge = np.flatnonzero(np.diff(white))
        starts, ends = edge[::2] + 1, edge[1::2] + 1
        # A stop or comma after an ASCII letter, at the end of a chunk.
        last, before = x[ends - 1], x[np.maximum(ends - 2, 0)]
        mark = ((last == 46) | (last == 44)) & (before >= 97) & (before <= 122) & (ends - starts > 1)
        stop = last == 46
        ends = ends - mark
        hashes = []
        for i in (0, 1):
            total = np.empty(n + 1, np.uint64)
            total[0] = 0
            np.cumsum(self.values[i][x] * self.power[i, :n], out=total[1:])
            hashes.append((total[ends] - total[starts]) * self.inverse[i, starts] + (ends - starts).astype(np.uint64))
        one, two = hashes
        distinct, first, which = np.unique(one, return_index=True, return_inverse=True)
        if (two != two[first][which]).any():  # two chunks of one hash: read all as they are
            return [self.plain(t.decode()) for t in texts]
        number = self._numbers(raw, distinct, two[first], starts[first], ends[first])
        if number is None:
            return [self.plain(t.decode()) for t in texts]
        begin = self.begin[number]
        count = self.begin[number + 1] - begin
        size = count[which] + mark
        at = np.cumsum(size) - size
        ids = np.empty(int(size.sum()), np.uint32)
        own = count[which]
        target = np.repeat(at - (np.cumsum(own) - own), own) + np.arange(int(own.sum()))
        source = np.repeat(begin[which] - (np.cumsum(own) - own), own) + np.arange(int(own.sum()))
        ids[target] = self.ids[source]
        tail = at + size - 1
        ids[tail[mark & stop]] = self.dot[0]
        ids[tail[mark & ~stop]] = self.comma[0]
        lengths = np.fromiter(map(len, texts), np.int64, len(texts)) + 1
        bounds = np.r_[at, len(ids)][np.searchsorted(starts, np.cumsum(np.r_[0, lengths]))]
        return [ids[s:e] for s, e in zip(bounds[:-1], bounds[1:], strict=True)]

    def _numbers(self, raw: bytes, one: np.ndarray, two: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray | None:
        """The number of each distinct chunk among the known ones; None where a hash is known for another chunk."""
        if len(self.keys) > self.limit:
            self.forget()
        place = np.searchsorted(self.keys, one)
        number = np.full(len(one), -1)
        near = np.flatnonzero(place < len(self.keys))
        near = near[self.keys[place[near]] == one[near]]
        number[near] = self.numbers[place[near]]
        if (self.check[number[near]] != two[near]).any():
            return None
        new = np.flatnonzero(number < 0)
        if len(new):
            chunks = [raw[s:e].decode() for s, e in zip(starts[new].tolist(), ends[new].tolist(), strict=True)]
            ids = [e.ids for e in self.tokenizer.encode_batch(chunks, add_special_tokens=False)]
            n = len(self.keys)
            m = int(self.begin[n])
            sizes = np.fromiter(map(len, ids), np.int64, len(ids))
            flat = np.fromiter((i for own in ids for i in own), np.uint32, int(sizes.sum()))
            while n + len(new) > len(self.check):
                self.check, self.begin = np.r_[self.check, np.zeros_like(self.check)], np.r_[self.begin, np.zeros(len(self.check), np.int64)]
            while m + len(flat) > len(self.ids):
                self.ids = np.r_[self.ids, np.zeros_like(self.ids)]
            self.check[n : n + len(new)] = two[new]
            self.begin[n + 1 : n + 1 + len(new)] = m + np.cumsum(sizes)
            self.ids[m : m + len(flat)] = flat
            number[new] = np.arange(n, n + len(new))
            self.keys, self.numbers = np.insert(self.keys, place[new], one[new]), np.insert(self.numbers, place[new], number[new])
        return number


@functools.lru_cache(maxsize=2)
def library_ids(path: str) -> LibraryIds:
    return LibraryIds(path)


def clear_library() -> None:
    library_ids.cache_clear()


class Packer:
    """Packs items (tokens, loss-bearing tokens; a segment each) into sequences within three limits. An item's loss-bearing
    tokens are its last ones, so a piece cut off its front bears loss only beyond what comes before them."""

    def __init__(self, tokens: int, segments: int, loss: int, cut: bool = True):
        self.limits, self.cut = np.array([tokens, segments, loss], float), cut
        self.open: np.ndarray | None = None

    def pack(self, size: np.ndarray, loss: np.ndarray, close: bool) -> list[tuple[int, int, int, bool]]:
        """[(item, start, length, new sequence)]: pieces in the order in which they fill sequences."""
        n, limits, out = len(size), self.limits, []
        size, loss, start = size.astype(float), loss.astype(float), np.zeros(n, np.int64)
        alive, left = np.ones(n, bool), self.open
        order = np.argsort(-size, kind="stable")
        size, loss, start, alive = size[order], loss[order], start[order], alive[order]
        while True:
            fresh = left is None
            if fresh:
                if not alive.any():
                    break
                left = limits.copy()
            fits = alive & (size <= left[0]) & (loss <= left[2]) if left[1] >= 1 else np.zeros(n, bool)
            if fits.any():
                w = left / limits
                score = size * (w[0] / limits[0]) + loss * (w[2] / limits[2]) + w[1] / limits[1]
                i = int(np.argmax(np.where(fits, score, -1.0)))
                out.append((int(order[i]), int(start[i]), int(size[i]), fresh))
                left = left - (size[i], 1, loss[i])
                alive[i] = False
            elif not alive.any():
                break
            elif self.cut and left[0] >= 1 and left[1] >= 1 and left[2] >= 1:
                i = int(np.argmax(alive))  # the longest at first
                lead = size[i] - loss[i]
                take = int(min(left[0], size[i] - 1, left[2] + lead))
                if take < 1:
                    left = None
                    continue
                bearing = max(0.0, take - lead)
                out.append((int(order[i]), int(start[i]), take, fresh))
                start[i] += take
                size[i] -= take
                loss[i] -= bearing
                left = left - (take, 1, bearing)
                if left[0] < 1 or left[2] < 1:
                    left = None
            elif fresh:
                raise ValueError("an example is over a limit and cutting is off")
            else:
                left = None
            if left is not None and left[0] < 1:
                left = None
        self.open = None if close else left
        return out


PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary, loss long"


def pack_documents(df: DataFrame, path: str, tokens: int = 4096, segments: int = SEGMENTS, loss: int | None = None, end_id: int = 2, ids: bool = True) -> DataFrame:
    """Pieces of all documents, each in one sequence at one offset; ids are little-endian unsigned 32-bit (null if ids=False);
    loss is how many of a piece's tokens bear loss.

    A document's first line is its prompt and bears no loss, if another follows; all other tokens do, the end token
    included. Whole sequences cut from long documents never leave their task; only the
    rest is shuffled, as 16-bit ids where the vocabulary allows."""
    loss = loss or tokens
    room = min(tokens, loss)

    def make():
        encode, part, n, row = library_ids(path), TaskContext.get().partitionId(), 0, TaskContext.get().partitionId() << 32

        def work(b):
            nonlocal n, row
            out = {f: [] for f in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids", "loss", "row")}
            first = encode([t[: t.index("\n")] if t and "\n" in t else None for t in b["text"]])
            for doc, own, lead in zip(b["doc_id"], encode(b["text"]), map(len, first), strict=True):
                own = np.append(own, np.uint32(end_id)).astype("<u4")
                total = len(own)
                row += 1
                whole = total // room * room
                for at in [*range(0, whole, room)]:
                    raw = own[at : at + room].tobytes()
                    for k, v in zip(out, (doc, at, room, zlib.crc32(raw), total, (((part << 32) + n) << 1) + 1, 0, raw if ids else None, max(0, at + room - max(at, lead)), row), strict=True):
                        out[k].append(v)
                    n += 1
                if whole < total:
                    rest = own[whole:]
                    raw = (rest.astype("<u2") if rest.max() < 65536 else rest).tobytes()
                    for k, v in zip(out, (doc, whole, total - whole, None, total, None, None, raw, total - max(whole, lead), row), strict=True):
                        out[k].append(v)
            return out

        return work

    cut = text_pass(df, ["doc_id", "text"], PIECES + ", row long", make, rows=1024, memo=("library", clear_library))
    keep = _scratch(df)
    cut = keep.keep(cut)
    full = cut.where("sequence_id is not null").drop("row")
    # By a number of its own, so that copies of a row are dealt to many tasks.
    rest = cut.where("sequence_id is null").repartition(max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))), "row").sortWithinPartitions("doc_id", "row")

    def run(batches):
        packer, part, seq, held = Packer(tokens, segments, loss), TaskContext.get().partitionId(), -1, []
        offset = 0

        def emit(rows, close):
            nonlocal seq, offset
            out = [[] for _ in range(9)]
            lengths, bearing = (np.array([r[c] for r in rows], np.int64) for c in ("length", "loss"))
            for item, start, length, fresh in packer.pack(lengths, bearing, close):
                if fresh:
                    seq, offset = seq + 1, 0
                r = rows[item]
                wide = len(r["ids"]) // r["length"]
                raw = np.frombuffer(r["ids"], f"<u{wide}")[start : start + length].astype("<u4").tobytes()
                for o, v in zip(out, (r["doc_id"], r["start"] + start, length, zlib.crc32(raw), r["doc_tokens"], ((part << 32) + seq) << 1, offset, raw if ids else None, max(0, start + length - max(start, r["length"] - r["loss"]))), strict=True):
                    o.append(v)
                offset += length
            return pa.RecordBatch.from_arrays([pa.array(o, f.type) for o, f in zip(out, batch_schema, strict=True)], schema=batch_schema)

        batch_schema = pa.schema([(n, pa.int64()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")] + [("ids", pa.binary()), ("loss", pa.int64())])
        for batch in batches:
            for at in range(0, batch.num_rows, BLOCK):
                held += batch.slice(at, BLOCK).to_pylist()
                if len(held) >= BLOCK:
                    yield emit(held, False)
                    held = []
        if held:
            yield emit(held, True)

    return full.unionByName(rest.mapInArrow(run, PIECES))


def _scratch(df):
    from placematch.llm.common import Scratch

    return Scratch(df.sparkSession, "packing")
