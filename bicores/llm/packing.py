"""Pack token ids into windows of fixed capacity by minimum bin slack.

Documents longer than a window give whole windows first; the rests meet in a pool. For each window the longest rest is fixed and a bitset of reachable sums is
grown length by length until the capacity is reached or the lengths are used up; the counts of the best sum are read back from the bitsets. A window that no multiset fills is topped up with the head
of another rest, and what is left at a task's end is cut into windows whose lengths are powers of two, which need no padding.

A task holds one pool of bounded size; nothing is shuffled, and a lost task gives the same pieces again. Null text counts as empty: its document is the end id alone.
Repeated rows are packed as often as they come; very long texts give many windows; an empty table gives an empty result; other columns aren't read.
"""

from __future__ import annotations

import os
import re
import zlib

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm.store import Kept, bounded_batches, released

CAPACITY, END_ID, POOL, KEEP = 2048, 1, 2048, 256
#: A worker keeps the ids of so many chunks and of so many words.
MOST_WORDS = 300_000
#: Letters, then ASCII marks: the vocabulary reads them as two parts.
WORD_AND_MARKS = re.compile(r"([^\W\d_]+)([!-/:-@\[-^`{-~]*)")
VOCABULARY = "word_bpe_49k.json"
OUT = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def byte_signs() -> list[str]:
    """The printable sign that stands for each byte in byte-level vocabularies: itself where Latin-1 prints it, else the next free one from code point 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


class WordIds(Kept):
    """Ids, as little-endian bytes, of chunks between ASCII white space, encoded once. White space only separates words for this vocabulary, so a text's ids are its chunks' ids in a row."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        super().__init__(MOST_WORDS)
        self.tokenizer, self.words, self.signs = Tokenizer.from_file(path), Kept(MOST_WORDS), byte_signs()
        self.split = self.tokenizer.model.tokenize
        self.marks = {"": b""}

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()

    def word(self, core: str) -> bytes:
        """Of a lower-case run of letters: what the model makes of its byte signs."""
        signs = core if core.isascii() else "".join(map(self.signs.__getitem__, core.encode()))
        return b"".join([t.id.to_bytes(4, "little") for t in self.split(signs)])

    def fresh(self, chunk: bytes, keep: bool = False) -> bytes:
        text = chunk.decode()
        parts = WORD_AND_MARKS.fullmatch(text)
        if not parts or not (core := parts[1]).isalpha() or max(core) >= "İ":
            return self.whole(text)
        core, mark = core.lower(), parts[2]  # such letters have one lower case each and stay apart from marks
        if (ids := self.words.get(core)) is None:
            ids = self.word(core)
            if keep:
                self.words.keep(core, ids)
        if (after := self.marks.get(mark)) is None:
            after = self.whole(mark)
            if len(self.marks) < 10_000:
                self.marks[mark] = after
        return ids + after

    def __missing__(self, chunk: bytes) -> bytes:
        return self.keep(chunk, self.fresh(chunk, True))

    def encode(self, text: str | None) -> np.ndarray:
        ids = b"".join(map(self.__getitem__, (text or "").encode().split()))
        return np.frombuffer(ids + END_ID.to_bytes(4, "little"), dtype="<u4")


_ENCODERS: dict[str, WordIds] = {}


def encoder(path: str | None) -> WordIds:
    """One per Python worker; without a path the installed public vocabulary is found by name."""
    if path is None:
        from bicores import _tokenizer_assets

        path = _tokenizer_assets.path(VOCABULARY)
    if path not in _ENCODERS:
        _ENCODERS[path] = WordIds(path)
    return _ENCODERS[path]


def best_fill(counts: dict[int, int], capacity: int) -> list[int]:
    """Lengths, each at most counts[length] times, whose sum comes closest to capacity without passing it."""
    mask, reach, steps = (1 << (capacity + 1)) - 1, 1, []
    for length in sorted(counts, reverse=True):
        if length > capacity:
            continue
        for _ in range(min(counts[length], capacity // length)):
            grown = (reach | reach << length) & mask
            if grown == reach:
                break
            steps.append((length, reach))
            reach = grown
            if reach >> capacity & 1:
                break
        if reach >> capacity & 1:
            break
    at, used = reach.bit_length() - 1, []
    for length, before in reversed(steps):
        if not before >> at & 1:
            used.append(length)
            at -= length
    return used


class Packer:
    def __init__(self, capacity: int, first_id: int):
        self.capacity, self.sequence, self.rows = capacity, first_id, []
        self.pool: dict[int, list[tuple]] = {}  # rest length -> (doc_id, ids, start)
        self.n = 0

    def put(self, doc_id, ids: np.ndarray) -> None:
        whole = len(ids) // self.capacity * self.capacity
        for start in range(0, whole, self.capacity):
            self.window([(doc_id, ids, start, self.capacity)])
        if whole < len(ids):
            self.keep(doc_id, ids, whole)

    def keep(self, doc_id, ids, start: int) -> None:
        self.pool.setdefault(len(ids) - start, []).append((doc_id, ids, start))
        self.n += 1

    def take(self, length: int) -> tuple:
        found = self.pool[length].pop()
        if not self.pool[length]:
            del self.pool[length]
        self.n -= 1
        return found

    def window(self, pieces: list[tuple]) -> None:
        offset = 0
        for doc_id, ids, start, length in pieces:
            self.rows.append((doc_id, start, length, zlib.crc32(ids[start : start + length].tobytes()), len(ids), self.sequence, offset))
            offset += length
        self.sequence += 1

    def pack(self, leave: int) -> None:
        """Fill windows until at most ``leave`` rests stay (0: all go)."""
        total = sum(k * len(v) for k, v in self.pool.items())
        while self.n > leave and total >= self.capacity:
            longest = max(self.pool)
            pieces = [(*self.take(longest), longest)]
            for length in best_fill({k: len(v) for k, v in self.pool.items()}, self.capacity - longest):
                pieces.append((*self.take(length), length))
            slack = self.capacity - sum(p[3] for p in pieces)
            if slack:
                doc_id, ids, start = self.take(max(self.pool))
                pieces.append((doc_id, ids, start, slack))
                self.keep(doc_id, ids, start + slack)
            self.window(pieces)
            total -= self.capacity
        if not leave:
            self.close()

    def close(self) -> None:
        rests = [(*self.take(k), k) for k in sorted(self.pool, reverse=True) for _ in range(len(self.pool[k]))]
        left = sum(r[3] for r in rests)
        while left:
            room, pieces = 1 << (left.bit_length() - 1), []
            left -= room
            while room:
                doc_id, ids, start, length = rests.pop()
                used = min(room, length)
                pieces.append((doc_id, ids, start, used))
                room -= used
                if used < length:
                    rests.append((doc_id, ids, start + used, length - used))
            self.window(pieces)


def pack_partition(batches, path: str | None, capacity: int):
    words, packer = encoder(path), Packer(capacity, TaskContext.get().partitionId() << 33)
    names = [x.split()[0] for x in OUT.split(", ")]

    def flush():
        rows, packer.rows = packer.rows, []
        out = pd.DataFrame(rows, columns=names)
        out["doc_id"] = out["doc_id"].astype("Int64")
        return out

    for batch in batches:
        for doc_id, text in zip(batch["doc_id"].tolist(), batch["text"], strict=True):
            packer.put(None if pd.isna(doc_id) else int(doc_id), words.encode(text))
            if packer.n >= POOL:
                packer.pack(KEEP)
            if len(packer.rows) >= 20_000:
                yield flush()
    packer.pack(0)
    if packer.rows:
        yield flush()
    released()


def pack(docs: DataFrame, id_col="doc_id", text_col="text", path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """One row per piece of a document: where it starts, how long it is, the CRC-32 of its ids, its window and its place there."""
    bounded_batches(docs.sparkSession)
    plain = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return plain.mapInPandas(lambda batches: pack_partition(batches, path, capacity), OUT)


def op9_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"))
