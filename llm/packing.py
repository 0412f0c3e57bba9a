"""Sum-of-squares packing of tokenised documents into sequences.

Documents longer than a sequence are cut; full pieces are sequences of their
own. The rest is packed bin by bin: a piece goes where the sum, over all
residual gaps, of the squared number of open bins with that gap becomes
smallest. Pieces are dealt to groups of bounded size that are packed apart;
bins that a group could not fill well give their pieces back, and those are
packed again in fewer groups, for as long as a pass fills some of them. Groups
never grow, so a task never holds more than a few thousand lengths.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import Scratch, cut, docs_of, slices

CAPACITY = 2048
#: Id that ends every document.
END = 0
#: Pieces of a group.
GROUP = 2048
#: A bin with at most this share free is done; others may be packed again.
SLACK = 0.002


def default_tokenizer() -> str:
    from certscope import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Encoder:
    """Ids of a ``tokenizers`` file, as that library gives them without adding
    special tokens.

    The library maps the file's added tokens wherever a text holds them; such a
    text goes through the library itself. All others go through the same
    vocabulary in the faster of the two installed BPE libraries."""

    def __init__(self, path: str):
        import json

        from certscope import _tokenizer_assets
        import tiktoken

        with open(path, encoding="utf-8") as f:
            stored = json.load(f)
        self.path, self.added = path, [t["content"] for t in stored.get("added_tokens", [])]
        special = {t["id"] for t in stored.get("added_tokens", [])}
        # Byte-level files write printable bytes as themselves, others from U+0100 on.
        plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
        letters = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in plain)}
        ranks = {bytes(letters[c] for c in token): i for token, i in stored["model"]["vocab"].items() if i not in special}
        self.fast = tiktoken.Encoding("packing", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.whole = None

    def __call__(self, text: str) -> np.ndarray:
        if any(t in text for t in self.added):
            if self.whole is None:
                from tokenizers import Tokenizer

                self.whole = Tokenizer.from_file(self.path)
            return np.array(self.whole.encode(text, add_special_tokens=False).ids, dtype="<u4")
        return self.fast.encode_to_numpy(text, disallowed_special=()).astype("<u4")


@cache
def encoder(path: str) -> Encoder:
    return Encoder(path)


def encode_ids(text: str, path: str) -> bytes:
    """Little-endian 32-bit ids of a text."""
    return encoder(path)(text).tobytes()


def cuts(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids; all but the first are full."""
    head = (n - 1) % capacity + 1
    return [(0, head)] + [(at, capacity) for at in range(head, n, capacity)]


def _pieces(path: str, capacity: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end = np.array([END], dtype="<u4").tobytes()
        for part in slices(batches, 64):
            rows: list[tuple] = []
            for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                ids = encode_ids(text or "", path) + end
                for k, (start, length) in enumerate(cuts(len(ids) // 4, capacity)):
                    rows.append((doc_id, k, start, length, zlib.crc32(ids[4 * start : 4 * (start + length)])))
            columns = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return run


def pack(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each length: the better of the plain sum-of-squares
    rule, which may open a bin while others would do, and the one that opens
    none as long as some bin takes the piece; of equal ones the plain rule."""
    plain, thrifty = (pack_by_squares(lengths, capacity, t) for t in (False, True))
    return plain if plain[0].max(initial=-1) <= thrifty[0].max(initial=-1) else thrifty


def pack_by_squares(lengths: np.ndarray, capacity: int, thrifty: bool) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each length by the sum-of-squares rule, longest first.

    A move from gap g to gap g - s changes the sum of squares by
    2 (N[g - s] - N[g]) + 2; a new bin has no first term, a full bin no
    second. Equal changes take the tightest gap. ``thrifty`` opens a bin only
    for what fits in no open one."""
    open_bins = np.zeros(capacity + 1, dtype=np.int64)
    stacks: dict[int, list[int]] = {}
    used: list[int] = []
    which, offset = np.zeros(len(lengths), dtype=np.int64), np.zeros(len(lengths), dtype=np.int64)
    for item in np.argsort(-lengths, kind="stable"):
        size = int(lengths[item])
        gaps = np.flatnonzero(open_bins[size:capacity]) + size  # gaps of open bins that take it
        after = gaps - size
        change = 2 * np.where(after > 0, open_bins[after], 0) - 2 * open_bins[gaps] + np.where(after > 0, 2, 1)
        fresh = 2 * open_bins[capacity - size] + 1 if size < capacity else 0
        if len(gaps) and (thrifty or change.min() <= fresh):
            gap = int(gaps[change.argmin()])
            bin_ = stacks[gap].pop()
            open_bins[gap] -= 1
        else:
            gap, bin_ = capacity, len(used)
            used.append(0)
        which[item], offset[item] = bin_, used[bin_]
        used[bin_] += size
        if gap > size:
            open_bins[gap - size] += 1
            stacks.setdefault(gap - size, []).append(bin_)
    return which, offset


def _pack_group(capacity: int):
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["length", "doc_id", "piece"], ascending=[False, True, True], kind="stable", na_position="first")
        which, offset = pack(frame["length"].to_numpy(), capacity)
        filled = np.bincount(which, weights=frame["length"].to_numpy()).astype(np.int64)
        return frame.assign(bin=which, offset=offset, filled=filled[which])

    return run


def plan_sequences(pieces: DataFrame, scratch: Scratch, capacity: int = CAPACITY, group: int = GROUP, slack: float = SLACK) -> DataFrame:
    """Sequence and offset of every piece (doc_id, piece, length, uid).

    A sequence is numbered by round, group and bin; a full piece by its uid.
    A round that leaves over four fifths of its pieces in bins with room is the
    last one: these lengths fill no bins, and more rounds would not either."""
    todo = pieces.filter(F.col("length") < capacity)
    done = pieces.filter(F.col("length") == capacity).select("*", (-1 - F.col("uid")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in pieces.schema) + ", grp long, bin long, offset long, filled long"
    left = todo.count()
    step = 0
    while left:
        groups = -(-left // group)
        packed = scratch.put(
            todo.withColumn("grp", F.pmod(F.xxhash64("uid", F.lit(step)), F.lit(groups))).groupBy("grp").applyInPandas(_pack_group(capacity), schema),
            f"packed{step}",
        )
        again = F.col("filled") < capacity * (1 - slack)
        before, left = left, packed.filter(again).count() if groups > 1 else 0
        if left > 0.8 * before:
            left = 0
        # Rounds shrink by a fifth at least: fewer than 2^8 of them. A group of
        # hashed pieces stays far below 2^16 bins, which leaves 2^39 groups.
        fixed = packed.filter(~again if left else F.lit(True)).select(*pieces.columns, F.expr(f"shiftleft({step}L, 55) | shiftleft(grp, 16) | bin").alias("sequence_id"), "offset")
        done = done.unionByName(fixed)
        todo = packed.filter(again).select(*pieces.columns)
        step += 1
    return done


def pack_documents(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32,
    sequence_id, offset.

    Null text is empty and has the end id alone; rows that share a doc_id are
    packed as rows of their own; a very long text is encoded whole, one at a
    time; columns of other names are ignored; an empty table gives no rows.
    Only documents longer than ``capacity`` are cut, the first piece then being
    the short one."""
    place = path or default_tokenizer()
    with Scratch(docs.sparkSession, "packing") as scratch:
        pieces = scratch.put(docs_of(docs).mapInArrow(_pieces(place, capacity), "doc_id long, piece int, start long, length long, ids_crc32 long").withColumn("uid", F.monotonically_increasing_id()), "pieces")
        planned = plan_sequences(pieces, scratch, capacity)
        return cut(planned.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"))
