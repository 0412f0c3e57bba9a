"""SimHash near-duplicates found through Golay-code fuzzy hashing.

A fingerprint has 64 bits in three segments. Two fingerprints that differ in
at most two bits agree on a whole segment (pigeonhole) and differ in at most
two bits of the next one. That next segment is decoded in the perfect binary
Golay code of length 23: its keys are the codewords within distance four, one
or six of them, and any two words at most two bits apart have a codeword in
common (the one nearest to a word between them is within four of both). A key
therefore is the number of the segment that must agree, its bits, and a
codeword of its successor. Rows that share a key are verified.

A key that very many different fingerprints share is not paired up: its
fingerprints go to all 65 words within one bit, and two of them at most two
bits apart meet at a word between them. No such word can hold more than 65
fingerprints, so the way beyond the limit is exact and linear.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import as_bytes, cut, docs_of, slices
from llm.graph import components

SEED = 42
#: Bits of each segment, and where it begins.
SEGMENTS = ((22, 0), (21, 22), (21, 43))
#: Generator polynomial of the Golay code (fixed value).
GENERATOR = 0b110001110101


def fingerprint(text: bytes | None, shingle: int = 3) -> int:
    """Unsigned 64-bit fingerprint of a text's words; no word gives zero."""
    words = (text or b"").lower().split()
    if not words:
        return 0
    if len(words) < shingle:
        parts = [b" ".join(words)]
    else:
        parts = map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False))
    digest = xxhash.xxh64_intdigest
    hashes = np.fromiter((digest(p, SEED) for p in parts), dtype=np.uint64)
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 15):
        part = hashes[at : at + (1 << 15)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.uint16)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little")


def _fingerprints(shingle: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            values = [fingerprint(t, shingle) for t in as_bytes(part.column(1))]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.array(values, dtype=np.uint64).view(np.int64))], ["doc_id", "fp"])

    return run


def _syndromes(words: np.ndarray) -> np.ndarray:
    """Remainder of each 23-bit word by the generator."""
    rest = words.astype(np.int64)
    for bit in range(22, 10, -1):
        rest = np.where(rest >> bit & 1, rest ^ (GENERATOR << (bit - 11)), rest)
    return rest


@cache
def golay_patterns() -> tuple[np.ndarray, np.ndarray]:
    """For each syndrome the patterns that lead to codewords within four bits:
    (2048, 6) patterns, and how many of them there are."""
    patterns, found = np.zeros((2048, 6), dtype=np.int64), np.zeros(2048, dtype=np.int64)
    for weight in range(5):
        words = np.array([sum(1 << i for i in c) for c in combinations(range(23), weight)], dtype=np.int64)
        for word, syndrome in zip(words, _syndromes(words), strict=True):
            patterns[syndrome, found[syndrome]] = word
            found[syndrome] += 1
    return patterns, found


def golay_keys(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, codeword index) of every codeword within four bits of each word."""
    patterns, found = golay_patterns()
    syndromes = _syndromes(words)
    counts = found[syndromes]
    rows = np.repeat(np.arange(len(words)), counts)
    within = np.arange(len(rows)) - np.repeat(np.cumsum(counts) - counts, counts)
    return rows, (words[rows] ^ patterns[syndromes[rows], within]) >> 11


def fuzzy_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in slices(batches, 4096):
        values = part.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
        pieces = [((values >> np.uint64(at)) & np.uint64((1 << bits) - 1)).astype(np.int64) for bits, at in SEGMENTS]
        for k in range(3):
            rows, index = golay_keys(pieces[(k + 1) % 3])
            keys = (np.int64(k) << 34) | (pieces[k][rows] << 12) | index
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(values[rows].view(np.int64))], ["key", "fp"])


def _one_bit_balls(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    flips = np.concatenate([np.zeros(1, dtype=np.uint64), np.uint64(1) << np.arange(64, dtype=np.uint64)])
    for part in slices(batches, 2048):
        values = part.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
        near = (values[:, None] ^ flips[None, :]).ravel()
        yield pa.RecordBatch.from_arrays([pa.array(near.view(np.int64)), pa.array(np.repeat(values, 65).view(np.int64))], ["ball", "fp"])


def close_pairs(prints: DataFrame, most_in_key: int = 32) -> DataFrame:
    """(a, b) edges between different fingerprints (column fp) so that those
    within two bits are connected exactly as by all such pairs."""
    keys = prints.select("fp").mapInArrow(fuzzy_keys, "key long, fp long")
    sizes = cut(keys.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter("n > 1"))
    shared = keys.join(sizes, "key")
    pairs = (
        shared.filter(F.col("n") <= most_in_key)
        .groupBy("key")
        .agg(F.collect_list("fp").alias("g"))
        .select(F.explode(F.expr("filter(flatten(transform(g, x -> transform(g, y -> struct(x AS a, y AS b)))), p -> p.a < p.b AND bit_count(p.a ^ p.b) <= 2)")).alias("p"))
        .select("p.a", "p.b")
    )
    crowded = shared.filter(F.col("n") > most_in_key).select("fp").distinct()
    met = (
        crowded.mapInArrow(_one_bit_balls, "ball long, fp long")
        .groupBy("ball")
        .agg(F.collect_list("fp").alias("g"))
        .filter(F.size("g") > 1)
        .select(F.array_min("g").alias("a"), F.explode("g").alias("b"))
        .filter("a <> b")
    )
    return pairs.unionByName(met).distinct()


def near_duplicates(docs: DataFrame, shingle: int = 3, most_in_key: int = 32) -> DataFrame:
    """One row per input row: doc_id, fingerprint (16 hex digits),
    component_id (smallest doc_id reachable over links of at most two bits).

    Copies meet as one fingerprint before any pairing. Defined cases: null and
    empty texts have fingerprint zero and link like any other; rows with a
    null doc_id belong to their component without naming it; repeated rows
    stay repeated; a very long text is hashed whole, one at a time; columns of
    other names are ignored; an empty table gives no rows."""
    rows = cut(docs_of(docs).mapInArrow(_fingerprints(shingle), "doc_id long, fp long"))
    prints = cut(rows.groupBy("fp").agg(F.min("doc_id").alias("first")))
    roots = components(close_pairs(prints, most_in_key)).select(F.col("node").alias("fp"), "root")
    named = cut(prints.join(roots, "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root")))
    least = cut(named.groupBy("root").agg(F.min("first").alias("component_id")))
    of_print = cut(named.join(least, "root").select("fp", "component_id"))
    return rows.join(of_print, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
