"""Byte-level BPE encoding with a hierarchical-bitmap rank queue, and decoding.

The pairs of a pre-token wait in one bucket per merge rank, each bucket a heap
of linked-list positions. Which buckets hold something is kept in a bitmap of
two levels (256 ranks to a word), so the next rank takes two find-first-set
steps however long the pre-token is. An entry whose pair has changed since is
skipped when it comes up. A pre-token of n bytes takes O(n log n) steps.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import cache
from heapq import heappop, heappush

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from llm.common import docs_of, slices

#: Pre-tokens (of 64 characters at most) whose codes a worker remembers, about
#: 280 bytes each; beyond it the older half goes.
MOST_REMEMBERED = 250_000


def default_ranks() -> str:
    from certscope import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@cache
def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


class RankQueue:
    """Bitmap and buckets, empty between pre-tokens so that they are reused.

    ``words[w]`` has a bit for each non-empty bucket of ranks 256w..256w+255;
    a bucket is None, one position, or a heap of several."""

    __slots__ = ("words", "buckets")

    def __init__(self, ranks: int):
        self.words = [0] * ((ranks >> 8) + 1)
        self.buckets: list[int | list[int] | None] = [None] * (ranks + 1)

    def add(self, rank: int, position: int) -> None:
        """Put a position into a bucket that holds one already."""
        held = self.buckets[rank]
        if type(held) is list:
            heappush(held, position)
        else:
            self.buckets[rank] = [held, position] if held < position else [position, held]


def merge(token: bytes, ranks: dict[bytes, int], queue: RankQueue) -> list[int]:
    """Ids of one pre-token."""
    whole = ranks.get(token)
    if whole is not None:
        return [whole]
    n = len(token)
    find, words, buckets, top = ranks.get, queue.words, queue.buckets, 0
    ends = list(range(1, n + 1))  # where the part that begins here ends; 0 once swallowed
    before = list(range(-1, n - 1))
    for i in range(n - 1):
        if (rank := find(token[i : i + 2])) is not None:
            if buckets[rank] is None:
                buckets[rank] = i
                words[rank >> 8] |= 1 << (rank & 255)
                top |= 1 << (rank >> 8)
            else:
                queue.add(rank, i)
    while top:
        at = (top & -top).bit_length() - 1
        word = words[at]
        low = word & -word
        rank = (at << 8) + low.bit_length() - 1
        i = buckets[rank]
        if type(i) is int:
            buckets[rank] = None
            words[at] = word = word ^ low
            if not word:
                top &= top - 1
        else:
            held, i = i, heappop(i)
            if len(held) == 1:
                buckets[rank] = held[0]
        middle = ends[i]
        if not middle or middle == n:
            continue
        end = ends[middle]
        if find(token[i:end]) != rank:
            continue  # stale: one side has grown since
        ends[i], ends[middle] = end, 0
        left = before[i]
        if end < n:
            before[end] = i
            if (rank := find(token[i : ends[end]])) is not None:
                if buckets[rank] is None:
                    buckets[rank] = i
                    words[rank >> 8] |= 1 << (rank & 255)
                    top |= 1 << (rank >> 8)
                else:
                    queue.add(rank, i)
        if left >= 0 and (rank := find(token[left:end])) is not None:
            if buckets[rank] is None:
                buckets[rank] = left
                words[rank >> 8] |= 1 << (rank & 255)
                top |= 1 << (rank >> 8)
            else:
                queue.add(rank, left)
    ids, i = [], 0
    while i < n:
        ids.append(ranks[token[i : ends[i]]])
        i = ends[i]
    return ids


class Encoder:
    """Encodes texts pre-token by pre-token; remembers those seen lately."""

    def __init__(self, path: str, pattern: str | None = None):
        from certscope import _tokenizer_assets

        self.ranks = load_ranks(path)
        self.queue = RankQueue(max(self.ranks.values()))
        self.tokens = {rank: token for token, rank in self.ranks.items()}
        self.split = regex.compile(pattern or _tokenizer_assets.PATTERN).findall

    def encode(self, text: str) -> list[int]:
        ids: list[int] = []
        for part in self.split(text):
            ids += merge(part.encode(), self.ranks, self.queue)
        return ids

    def decode(self, ids) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


class _Remembered(dict):
    """What is derived from a pre-token's ids, kept in two generations."""

    def __init__(self, encoder: Encoder):
        super().__init__()
        self.encoder, self.older = encoder, {}

    def __missing__(self, part: str) -> tuple[str, bytes]:
        value = self.older.get(part)
        if value is None:
            ids = merge(part.encode(), self.encoder.ranks, self.encoder.queue)
            value = (" ".join(map(str, ids)), self.encoder.decode(ids))
        if len(part) <= 64:
            if len(self) >= MOST_REMEMBERED // 2:
                self.older = dict(self)
                self.clear()
            self[part] = value
        return value


@cache
def _remembered(path: str) -> _Remembered:
    return _Remembered(Encoder(path))


def _encode(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _remembered(path)
        split, look = known.encoder.split, known.__getitem__
        for part in slices(batches):
            counts, ids_sha, text_sha = [], [], []
            for text in part.column(1).to_pylist():
                pairs = list(map(look, split(text or "")))
                ids = " ".join([p[0] for p in pairs])
                counts.append(ids.count(" ") + 1 if ids else 0)
                ids_sha.append(hashlib.sha256(ids.encode()).hexdigest())
                text_sha.append(hashlib.sha256(b"".join([p[1] for p in pairs])).hexdigest())
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(counts, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def encode_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """One row per row: doc_id, n_tokens, ids_sha256, decoded_sha256.

    A null text counts as empty (no ids); repeated rows stay repeated; a very
    long text is encoded whole, one at a time, and a very long pre-token in
    O(n log n); columns of other names are ignored; an empty table gives no
    rows. Strings of special tokens are plain text."""
    return docs_of(docs).mapInArrow(_encode(path or default_ranks()), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id and ids (array of int) of every text."""
    place = path or default_ranks()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(place)
        for part in slices(batches):
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([encoder.encode(t or "") for t in part.column(1).to_pylist()], pa.list_(pa.int32()))], ["doc_id", "ids"])

    return docs_of(docs).mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id and text of every row of ids; bytes that are no UTF-8 are replaced."""
    place = path or default_ranks()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(place)
        for part in slices(batches):
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([encoder.decode(i or []).decode("utf-8", "replace") for i in part.column(1).to_pylist()], pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")
