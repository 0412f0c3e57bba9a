"""Removal of long repeated word spans by compacting a sparse de Bruijn graph.

Token k-mers are the edges of the graph. Of the k-mers inside each window the
one with the least hash is its anchor, which depends on the window's words
alone, so equal windows anywhere have the same anchor at the same place.
Consecutive windows of one document with one anchor form a path without
branches and are stored as one row: anchor, hash of the whole path, document
and position. Then joins do the rest:

1. anchors of a single document end here, with all their windows;
2. equal paths under one anchor compact to one, represented by its smallest
   document; every other document's copy is repeated as a whole;
3. only where different paths share an anchor (the graph branches there, at
   the end of a passage or beside an edit) the representatives go back to
   their source coordinates and are compared window by window.

The spans found are cut out of the source documents at the end.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import Scratch, as_bytes, cut, numbered, slices

WINDOW, ANCHOR = 50, 16
#: Words worked on at once by a task (a longer document is taken as a whole).
CHUNK = 200_000
#: Hashes of words that a worker remembers.
MOST_REMEMBERED = 200_000
_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= MOST_REMEMBERED:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word, 7)
        return h


@cache
def _hashes() -> _Hashes:
    return _Hashes()


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(_hashes().__getitem__, words), dtype=np.uint64, count=len(words))


class Powers:
    """Powers of the base and of its inverse, as long as needed so far."""

    up = down = np.ones(1, dtype=np.uint64)

    @classmethod
    def reach(cls, n: int) -> None:
        if len(cls.up) < n:
            n = 1 << n.bit_length()
            cls.up = np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(n, _BASE, np.uint64))])
            cls.down = np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(n, _INVERSE, np.uint64))])


def span_hashes(prefix: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """Hash of the words in [start, stop), the same wherever the span stands."""
    return _mix((prefix[stop] - prefix[start]) * Powers.up[start] + (stop - start).astype(np.uint64))


def prefix_of(x: np.ndarray) -> np.ndarray:
    Powers.reach(len(x) + 1)
    return np.concatenate([np.zeros(1, np.uint64), np.cumsum(x * Powers.down[: len(x)], dtype=np.uint64)])


def paths(x: np.ndarray, lengths: np.ndarray, window: int, anchor: int):
    """Paths of the documents whose word hashes stand one after another in x:
    (document, first window's word in it, windows, anchor's place from there,
    anchor hash, path hash)."""
    offsets = np.concatenate([[0], np.cumsum(lengths)])
    prefix = prefix_of(_mix(x))
    kmers = len(x) - anchor + 1
    grams = span_hashes(prefix_of(x), np.arange(kmers), np.arange(kmers) + anchor)
    # Place of the leftmost least k-mer among `reach` of them, by doubling.
    reach = window - anchor + 1
    least, size = np.arange(kmers), 1
    while size < reach:
        step = min(size, reach - size)
        left, right = least[: len(least) - step], least[step:]
        least = np.where(grams[right] < grams[left], right, left)
        size += step
    counts = np.maximum(lengths - window + 1, 0)
    total = int(counts.sum())
    doc = np.repeat(np.arange(len(lengths)), counts)
    start = np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts) + offsets[doc]
    at = least[start]
    first = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1]) | (doc[1:] != doc[:-1])])) if total else np.zeros(0, dtype=np.int64)
    n = np.diff(np.append(first, total))
    begin = start[first]
    return doc[first], begin - offsets[doc[first]], n, at[first] - begin, grams[at[first]], span_hashes(prefix, begin, begin + n + window - 1)


def _long(x: np.ndarray) -> pa.Array:
    return pa.array(x.astype(np.uint64).view(np.int64))


def _edges(window: int, anchor: int, shared: bool):
    def flush(rows: list[int], ids: list[int], parts: list[np.ndarray]) -> pa.RecordBatch:
        lengths = np.array([len(p) for p in parts])
        doc, begin, n, place, a, v = paths(np.concatenate(parts), lengths, window, anchor)
        columns = {"a": _long(a), "v": _long(v), "row": pa.array(np.array(rows, dtype=np.int64)[doc]), "at": pa.array(begin << 24 | n << 12 | place)}
        if shared:
            columns["doc_id"] = pa.array(np.array(ids, dtype=np.int64)[doc])
        return pa.RecordBatch.from_pydict(columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, ids, parts, held = [], [], [], 0
        for part in slices(batches, 64):
            for row, doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), as_bytes(part.column(2)), strict=True):
                words = (text or b"").split()
                if doc_id is None or len(words) < window:
                    continue
                rows.append(row)
                ids.append(doc_id)
                parts.append(word_hashes(words))
                held += len(words)
                if held >= CHUNK:
                    yield flush(rows, ids, parts)
                    rows, ids, parts, held = [], [], [], 0
        if rows:
            yield flush(rows, ids, parts)

    return run


def _windows(window: int, shared: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, 32):
            columns = [[], [], [], [], []]
            for number, doc_id, text, wanted in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), as_bytes(part.column(2)), part.column(3), strict=True):
                x = word_hashes((text or b"").split())
                prefix = prefix_of(_mix(x))
                a = wanted.values.field("a").to_numpy().view(np.uint64)
                at = wanted.values.field("at").to_numpy()
                n, place, begin = at >> 12 & 4095, at & 4095, at >> 24
                row = np.repeat(np.arange(len(at)), n)
                step = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
                start = begin[row] + step
                key = _mix(a[row] + (place[row] - step).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
                for c, values in zip(columns, (key, span_hashes(prefix, start, start + window), np.full(len(row), number), start, np.full(len(row), doc_id)), strict=True):
                    c.append(values)
            key, own, number, start, doc = (np.concatenate(c) for c in columns)
            found = {"key": _long(key), "own": _long(own), "row": pa.array(number), "start": pa.array(start)}
            yield pa.RecordBatch.from_pydict(found | ({"doc_id": pa.array(doc)} if shared else {}))

    return run


def repeated_spans(docs: DataFrame, shared: bool, window: int = WINDOW, anchor: int = ANCHOR) -> DataFrame:
    """(row, spans) from (row, doc_id, text): for each row with something to
    remove the word spans, packed as 4096 * start + length, that windows cover
    whose words also start in a document with a smaller doc_id. A row's spans
    are at most as many as its windows. Where no rows are ``shared``, row and
    doc_id are the same and only one of them travels."""
    doc, more = ("doc_id", ", doc_id long") if shared else ("row", "")
    with Scratch(docs.sparkSession, "spans") as scratch:
        edges = scratch.put(docs.mapInArrow(_edges(window, anchor, shared), "a long, v long, row long, at long" + more), "edges")
        several = scratch.put(edges.groupBy("a").agg(F.min(doc).alias("lo"), F.max(doc).alias("hi")).filter("lo < hi").select("a"), "several")
        repeated = scratch.put(edges.join(several, "a"), "repeated")
        scratch.drop("edges")
        merged = scratch.put(repeated.groupBy("a", "v").agg(F.min(doc).alias("m")), "merged")
        length = F.expr(f"(at >> 12 & 4095) + {window - 1}")
        whole = repeated.join(merged, ["a", "v"]).filter(F.col(doc) > F.col("m")).select("row", (F.expr("at >> 24") * 4096 + length).alias("span"))
        # Representatives of anchors at which paths differ, back at their
        # sources: at each place where the document has the path.
        branching = scratch.put(merged.groupBy("a").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("a"), "branching")
        several_ways = merged.join(branching, "a").withColumnRenamed("m", doc)
        wanted = repeated.join(several_ways, ["a", "v", doc]).groupBy("row").agg(F.collect_list(F.struct("a", "at")).alias("wanted"))
        source = docs.join(wanted, "row").select("row", "doc_id", "text", "wanted")
        windows = scratch.put(source.mapInArrow(_windows(window, shared), "key long, own long, row long, start long" + more), "windows")
        shared_windows = scratch.put(windows.groupBy("key", "own").agg(F.min(doc).alias("lo"), F.max(doc).alias("hi")).filter("lo < hi").select("key", "own", "lo"), "shared")
        single = windows.join(shared_windows, ["key", "own"]).filter(F.col(doc) > F.col("lo")).select("row", (F.col("start") * 4096 + window).alias("span"))
        return cut(whole.unionByName(single).groupBy("row").agg(F.collect_list("span").alias("spans")))


def _kept(words: list[bytes], spans: np.ndarray | None) -> list[bytes]:
    if spans is None or not len(spans):
        return words
    edge = np.zeros(len(words) + 1, dtype=np.int64)
    start = np.minimum(spans >> 12, len(words))
    np.add.at(edge, start, 1)
    np.add.at(edge, np.minimum(start + (spans & 4095), len(words)), -1)
    covered = np.cumsum(edge[:-1]) > 0
    return [w for w, gone in zip(words, covered.tolist(), strict=True) if not gone]


def _cut_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in slices(batches):
        rows = [[], [], [], []]
        for text, spans in zip(as_bytes(part.column(2)), part.column(3), strict=True):
            words = (text or b"").split()
            kept = _kept(words, spans.values.to_numpy() if spans.is_valid else None)
            joined = b" ".join(kept)
            changed = len(kept) < len(words)
            for c, value in zip(rows, (len(words), len(words) - len(kept), hashlib.sha256(joined).hexdigest(), joined.decode() if changed else None), strict=True):
                c.append(value)
        yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *(pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True))], ["row", "doc_id", "n_words", "n_removed", "kept_sha256", "new_text"])


CUT_OUT = "row long, doc_id long, n_words long, n_removed long, kept_sha256 string, new_text string"


def _rows_of(numbered_docs: DataFrame, name: str) -> DataFrame:
    return numbered_docs.select(F.col(name).alias("row"), numbered_docs["doc_id"].cast("long").alias("doc_id"), numbered_docs["text"].alias("text"))


def remove_repeats(docs: DataFrame, window: int = WINDOW, anchor: int = ANCHOR) -> DataFrame:
    """One row per row: doc_id, n_words, n_removed, kept_sha256 and new_text
    (the kept words joined by one space; null where nothing was removed).

    Windows are judged on the input. A null text has no words; texts shorter
    than a window stay whole; a very long text is held as a whole by its task,
    one at a time; a null doc_id loses nothing and makes no other lose
    anything; rows that share a doc_id are texts of their own, none of which
    makes another of them lose anything; columns of other names are ignored;
    an empty table gives no rows."""
    numbered_docs, name, shared = numbered(docs)
    rows = _rows_of(numbered_docs, name)
    spans = repeated_spans(rows, shared, window, anchor)
    return rows.join(spans, "row", "left").select("row", "doc_id", "text", "spans").mapInArrow(_cut_out, CUT_OUT).drop("row")


def without_repeats(docs: DataFrame) -> DataFrame:
    """``docs`` with all its columns, repeated spans cut out of ``text`` and
    ``n_chars`` following it; untouched texts stay as they are. Cases as in
    ``remove_repeats``; no row goes."""
    numbered_docs, name, shared = numbered(docs)
    rows = _rows_of(numbered_docs, name)
    changed_rows = rows.join(repeated_spans(rows, shared), "row")
    new = changed_rows.select("row", "doc_id", "text", "spans").mapInArrow(_cut_out, CUT_OUT).filter("n_removed > 0").select(F.col("row").alias("_id"), F.col("new_text").alias("_cut"))
    out = numbered_docs.join(new, numbered_docs[name] == new["_id"], "left")
    changed, cut_text = new["_id"].isNotNull(), new["_cut"]
    columns = {"text": F.when(changed, cut_text).otherwise(numbered_docs["text"])}
    if "n_chars" in docs.columns:
        columns["n_chars"] = F.when(changed, F.length(cut_text).cast("long")).otherwise(numbered_docs["n_chars"])
    return out.select([columns[c].alias(c) if c in columns else numbered_docs[c] for c in docs.columns])
