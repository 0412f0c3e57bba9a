"""Language-model scores by deleted interpolation.

A bigram model: the maximum-likelihood estimates of the bigram, of the word
alone and a uniform one are mixed; the weights depend on how often the context
was seen (one bucket per power of two) and are learned by expectation-
maximisation on a fold of the training documents whose own counts are deleted
from the estimates meanwhile. Estimates are exact quotients of counts, so the
probabilities of all words and of one unknown word sum to one.

Documents are dealt to blocks of bounded size, a few at a time: rows that stand
together travel as one compressed bundle, which takes less than two thirds of
what Spark's own compression makes of them row by row. A block states each different
word and bigram it holds once, with its own counts, as sorted byte-planed
hashes; the statements meet by hash range, and a block hears back only about
those whose totals differ from its own, by their place in its statement.
Statements travel to their ranges, and answers back, in as many steps as keep
the rows of a step at ``FAN`` a block, however many blocks and ranges there
are.

A block then notes the counts behind each of its tokens, in an order that
compresses well. Weights are fitted to a histogram of held-out estimates (six
steps to an octave, for this fit alone), and once they are known the scores
follow from the noted counts.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import Scratch, as_bytes, cut, docs_of, slices
from llm.substring_dedup import _mix, word_hashes

#: Text of a block, in bytes.
BLOCK_BYTES = 6 << 20
#: Bundles of a block, on average; what a block holds differs little from its size then.
BUNDLES = 192
#: Hashes of the end of a text and of the context before its first token.
END, BEGIN = np.uint64(0x51ED270B2A5C63F1), np.uint64(0xA24BAED4963EE407)
_PAIR = np.uint64(0x9FB21C651E98DF25)
#: Steps to an octave of the histogram that weights are fitted to.
STEPS = 6
#: Rows that a block sends out, or a group of a step, at most.
FAN = 256
FOLDS, HELD_OUT, DELETED = 10, 0, 1


def planes(values: np.ndarray) -> bytes:
    """64-bit integers byte plane by byte plane: equal high bytes compress."""
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8).T).tobytes()


def from_planes(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, dtype=np.uint8).reshape(8, -1)
    return np.ascontiguousarray(raw.T).view("<u8").ravel().astype(np.uint64)


def statement(keys: np.ndarray, counts: np.ndarray, deleted: np.ndarray) -> bytes:
    """Sorted keys with two counts each."""
    steps = np.diff(keys, prepend=np.uint64(0))
    return zlib.compress(planes(steps) + planes(counts) + planes(deleted), 1)


def read_statement(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    raw = zlib.decompress(data)
    size = len(raw) // 3
    steps, counts, deleted = (from_planes(raw[i * size : (i + 1) * size]) for i in range(3))
    return np.cumsum(steps, dtype=np.uint64), counts.astype(np.int64), deleted.astype(np.int64)


def homes(keys: np.ndarray, ranges: int) -> np.ndarray:
    """Range of each key."""
    return (((keys >> np.uint64(32)) * np.uint64(ranges)) >> np.uint64(32)).astype(np.int64)


def runs(values: np.ndarray) -> list[tuple[int, int, int]]:
    """(value, begin, end) of the runs of sorted values."""
    first = np.flatnonzero(np.diff(values, prepend=-1))
    return [(int(values[lo]), int(lo), int(hi)) for lo, hi in zip(first, np.append(first[1:], len(values)), strict=True)]


class Plan:
    """Steps on the way from blocks to ranges.

    With L steps of fan F there are F^L ranges for as many blocks at most. A
    group of step l holds what F^l blocks say about one of F^l parts of all
    ranges, so it is as large as a block; it sends F rows on, and F back."""

    def __init__(self, blocks: int, fan: int = FAN):
        self.steps = 1
        while fan**self.steps < blocks:
            self.steps += 1
        self.fan = 1
        while self.fan**self.steps < blocks:
            self.fan += 1
        self.blocks, self.ranges = blocks, self.fan**self.steps

    def part(self, home, step: int):
        return home // self.fan ** (self.steps - step)

    def chunk(self, block: int, step: int) -> int:
        return block // self.fan**step


class Block:
    """Tokens of a block's documents and what the block itself counts."""

    def __init__(self, texts: list[bytes | None], folds: np.ndarray):
        parts = [np.append(word_hashes((t or b"").lower().split()), END) for t in texts]
        self.lengths = np.array([len(p) for p in parts])
        self.starts = np.cumsum(self.lengths) - self.lengths
        x = np.concatenate(parts)
        before = np.concatenate([[BEGIN], x[:-1]])
        before[self.starts] = BEGIN
        learned = np.repeat((folds > HELD_OUT).astype(np.int64), self.lengths)
        deleted = np.repeat((folds == DELETED).astype(np.int64), self.lengths)
        one = np.append(_mix(x), _mix(np.array([BEGIN])))
        self.kinds = []
        first = np.zeros(len(x), dtype=bool)
        first[self.starts] = True
        for k, keys in enumerate((one, _mix(_mix(before) * _PAIR + x))):
            unique, place = np.unique(keys, return_inverse=True)
            own_counts = []
            for weight in (learned, deleted):
                own = np.bincount(place[: len(x)], weights=weight, minlength=len(unique)).astype(np.int64)
                if k == 0:
                    own[place[-1]] += int(weight[first].sum())
                own_counts.append(own)
            self.kinds.append((unique, place, *own_counts))
        self.edges: list[dict[int, tuple[int, int]]] = []

    def split(self, ranges: int) -> None:
        """Where each range begins and ends: keys split by their high bits."""
        for keys, *_ in self.kinds:
            home = homes(keys, ranges)
            first = np.flatnonzero(np.diff(home, prepend=-1))
            self.edges.append({int(home[lo]): (int(lo), int(hi)) for lo, hi in zip(first, np.append(first[1:], len(keys)), strict=True)})

    def hear(self, kind: int, home: int, data: bytes) -> None:
        """Take over totals; they come by place in the range, not by key."""
        places, counts, deleted = read_statement(data)
        at = self.edges[kind][home][0] + places.astype(np.int64)
        self.kinds[kind][2][at], self.kinds[kind][3][at] = counts, deleted

    def seen(self, without_deleted: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Counts of each token's context, bigram and word."""
        (_, place, counts, deleted), (_, pair_place, pairs, pairs_deleted) = self.kinds
        if without_deleted:
            counts, pairs = counts - deleted, pairs - pairs_deleted
        word = counts[place[:-1]]
        context = np.concatenate([[0], word[:-1]])
        context[self.starts] = counts[place[-1]]
        return context, pairs[pair_place], word


def codes(context: np.ndarray, pair: np.ndarray, word: np.ndarray) -> np.ndarray:
    """bucket << 16 | quantised pair estimate << 8 | quantised word count."""
    bucket = np.where(context > 0, np.minimum(np.log2(np.maximum(context, 1)).astype(np.int64) + 1, 63), 0)
    ratio = np.where(pair > 0, 1 + np.rint(STEPS * np.log2(np.maximum(context, 1) / np.maximum(pair, 1))), 0)
    count = np.where(word > 0, 1 + np.rint(STEPS * np.log2(np.maximum(word, 1))), 0)
    return (bucket << 16) | (np.clip(ratio, 0, 255).astype(np.int64) << 8) | np.clip(count, 0, 255).astype(np.int64)


def estimates(context: np.ndarray, pair: np.ndarray, word: np.ndarray, tokens: int, types: int) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, three estimates) of tokens with such counts."""
    bucket = np.where(context > 0, np.minimum(np.log2(np.maximum(context, 1)).astype(np.int64) + 1, 63), 0)
    return bucket, np.stack([pair / np.maximum(context, 1), word / max(tokens, 1), np.full(len(context), 1 / (types + 1))], axis=1)


def coded_estimates(code: np.ndarray, tokens: int, types: int) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, three estimates) that a code of the histogram stands for."""
    pair, word = code >> 8 & 255, code & 255
    two = np.where(pair > 0, 2.0 ** (-(pair - 1) / STEPS), 0.0)
    one = np.where(word > 0, 2.0 ** ((word - 1) / STEPS) / max(tokens, 1), 0.0)
    return code >> 16, np.stack([two, np.minimum(one, 1.0), np.full(len(code), 1 / (types + 1))], axis=1)


def learn_weights(code: np.ndarray, n: np.ndarray, tokens: int, types: int, rounds: int = 40) -> np.ndarray:
    """Mixture weights (64 buckets x 3). A bucket without held-out tokens takes
    the weights of all buckets together; a context that was never seen has no
    bigram estimate and gives it no weight."""
    bucket, chances = coded_estimates(code, tokens, types)

    def fit(rows: np.ndarray) -> np.ndarray:
        mix = np.full(3, 1 / 3)
        for _ in range(rounds):
            share = chances[rows] * mix
            share /= share.sum(axis=1, keepdims=True)
            mix = np.maximum((share * n[rows, None]).sum(axis=0) / n[rows].sum(), 1e-9)
            mix /= mix.sum()
        return mix

    every = fit(np.arange(len(code))) if len(code) else np.full(3, 1 / 3)
    weights = np.tile(every, (64, 1))
    for b in np.unique(bucket):
        weights[b] = fit(np.flatnonzero(bucket == b))
    weights[0, 0] = 0
    weights[0] /= weights[0].sum()
    return weights


def _bundles(most_bytes: int):
    """Rows that stand together, compressed as one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, 4096, most_bytes):
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, part.schema) as writer:
                writer.write_batch(part)
            yield pa.RecordBatch.from_arrays([pa.array([zstandard.ZstdCompressor(3).compress(sink.getvalue())], pa.binary())], ["bundle"])

    return run


def _unbundled(table: pa.Table) -> pa.Table:
    """The rows that a block's bundles hold; rows that came alone stay so."""
    if "bundle" not in table.column_names or not table.num_rows:
        return table
    unpack = zstandard.ZstdDecompressor().decompress
    return pa.concat_tables(pa.ipc.open_stream(unpack(b.as_buffer())).read_all() for b in table.column("bundle"))


def _block_of(table: pa.Table) -> Block:
    return Block([t for c in table.column("text").chunks for t in as_bytes(c)], table.column("fold").to_numpy())


#: What travels between blocks and ranges: rows for a part and a chunk, each
#: with entries of one block (kind 0: words, 1: bigrams, 2: number of types).
PARCEL = "part long, chunk long, entries array<struct<block:long,kind:long,home:long,data:binary>>"
_ENTRIES = pa.list_(pa.struct([("block", pa.int64()), ("kind", pa.int64()), ("home", pa.int64()), ("data", pa.binary())]))


def _parcels(sorted_out: dict[tuple[int, int], list[tuple]]) -> pa.Table:
    entries = [[dict(zip(("block", "kind", "home", "data"), e, strict=True)) for e in v] for v in sorted_out.values()]
    return pa.table({"part": pa.array([k[0] for k in sorted_out], pa.int64()), "chunk": pa.array([k[1] for k in sorted_out], pa.int64()), "entries": pa.array(entries, _ENTRIES)})


def _entries(table: pa.Table) -> Iterator[tuple[int, int, int, bytes]]:
    for row in table.column("entries"):
        for e in row.as_py():
            yield e["block"], e["kind"], e["home"], e["data"]


def _state(plan: Plan):
    """What a block says, by part of the first step."""

    def run(table: pa.Table) -> pa.Table:
        block, number = _block_of(_unbundled(table)), table.column("block")[0].as_py()
        out: dict[tuple[int, int], list[tuple]] = {}
        for kind, (keys, _, counts, deleted) in enumerate(block.kinds):
            for part, lo, hi in runs(plan.part(homes(keys, plan.ranges), 1)):
                out.setdefault((part, plan.chunk(number, 1)), []).append((number, kind, 0, statement(keys[lo:hi], counts[lo:hi], deleted[lo:hi])))
        return _parcels(out)

    return run


def _onward(plan: Plan, step: int):
    """From groups of a step to those of the next one: finer parts of more blocks."""

    def run(table: pa.Table) -> pa.Table:
        out: dict[tuple[int, int], list[tuple]] = {}
        for block, kind, _, data in _entries(table):
            keys, counts, deleted = read_statement(data)
            for part, lo, hi in runs(plan.part(homes(keys, plan.ranges), step + 1)):
                out.setdefault((part, plan.chunk(block, step + 1)), []).append((block, kind, 0, statement(keys[lo:hi], counts[lo:hi], deleted[lo:hi])))
        return _parcels(out)

    return run


def _answer(plan: Plan):
    """What the last step's groups, a range each, tell the blocks."""

    def run(table: pa.Table) -> pa.Table:
        home = table.column("part")[0].as_py()
        heard = list(_entries(table))
        out: dict[tuple[int, int], list[tuple]] = {}
        back = plan.steps - 1

        def tell(block: int, kind: int, data: bytes) -> None:
            out.setdefault((int(plan.part(home, back)) if back else 0, plan.chunk(block, back)), []).append((block, kind, home, data))

        begin = _mix(np.array([BEGIN]))[0]
        for kind in (0, 1):
            own = [e for e in heard if e[1] == kind]
            if not own:
                continue
            stated = [read_statement(e[3]) for e in own]
            unique, place = np.unique(np.concatenate([s[0] for s in stated]), return_inverse=True)
            totals = [np.bincount(place, weights=np.concatenate([s[j] for s in stated]), minlength=len(unique)).astype(np.int64) for j in (1, 2)]
            at = 0
            for (block, *_), (keys, counts, deleted) in zip(own, stated, strict=True):
                mine = place[at : at + len(keys)]
                at += len(keys)
                news = np.flatnonzero((totals[0][mine] != counts) | (totals[1][mine] != deleted))
                if len(news):
                    tell(block, kind, statement(news.astype(np.uint64), totals[0][mine[news]], totals[1][mine[news]]))
            if kind == 0:  # how many different words were learned here, to some block
                types = int(((totals[0] > 0) & (unique != begin)).sum())
                tell(home % plan.blocks, 2, types.to_bytes(8, "little"))
        return _parcels(out)

    return run


def _backward(plan: Plan, step: int):
    """From groups of a step back to those of the one before."""

    def run(table: pa.Table) -> pa.Table:
        out: dict[tuple[int, int], list[tuple]] = {}
        for block, kind, home, data in _entries(table):
            out.setdefault((int(plan.part(home, step - 1)) if step > 1 else 0, plan.chunk(block, step - 1)), []).append((block, kind, home, data))
        return _parcels(out)

    return run


def exchange(dealt: DataFrame, plan: Plan) -> tuple[DataFrame, DataFrame]:
    """(statements of the last step, answers by block in column chunk)."""
    parcels = dealt.groupBy("block").applyInArrow(_state(plan), PARCEL)
    for step in range(1, plan.steps):
        parcels = parcels.groupBy("part", "chunk").applyInArrow(_onward(plan, step), PARCEL)
    answers = parcels.groupBy("part", "chunk").applyInArrow(_answer(plan), PARCEL)
    for step in range(plan.steps - 1, 0, -1):
        answers = answers.groupBy("part", "chunk").applyInArrow(_backward(plan, step), PARCEL)
    return parcels, answers


CODED = "doc_id long, fold long, n_tokens long, n_known long, base double, counts binary, deleted binary, types long"


def _packed(code: np.ndarray) -> bytes:
    return zlib.compress(np.diff(np.sort(code), prepend=0).astype("<u4").tobytes(), 1)


def _unpacked(data: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(zlib.decompress(data), dtype="<u4").astype(np.int64))


def pack_counts(context: np.ndarray, pair: np.ndarray, word: np.ndarray) -> bytes:
    """The counts behind a document's tokens, sorted."""
    order = np.lexsort((pair, word, context))
    return zstandard.ZstdCompressor(3).compress(planes(np.diff(context[order], prepend=0)) + planes(pair[order]) + planes(word[order]))


def unpack_counts(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(data)
    size = len(raw) // 3
    steps, pair, word = (from_planes(raw[i * size : (i + 1) * size]).astype(np.int64) for i in range(3))
    return np.cumsum(steps), pair, word


def _code(plan: Plan):
    def run(docs: pa.Table, answers: pa.Table) -> pa.Table:
        types = 0
        block = None
        docs = _unbundled(docs)
        if docs.num_rows:
            block = _block_of(docs)
            block.split(plan.ranges)
        for _, kind, home, data in _entries(answers):
            if kind == 2:
                types += int.from_bytes(data, "little")
            else:
                block.hear(kind, home, data)
        rows: list[list] = [[] for _ in range(8)]
        if block is not None:
            context, pair, word = block.seen(False)
            lesser = codes(*block.seen(True))
            known = np.add.reduceat((word > 0).astype(np.int64), block.starts)
            base = np.add.reduceat(np.log10(word + 0.1), block.starts)
            folds = docs.column("fold").to_pylist()
            for i, doc_id in enumerate(docs.column("doc_id").to_pylist()):
                own = slice(block.starts[i], block.starts[i] + block.lengths[i])
                deleted = _packed(lesser[own]) if folds[i] == DELETED else None
                for column, value in zip(rows, (doc_id, folds[i], int(block.lengths[i]), int(known[i]), float(base[i]), pack_counts(context[own], pair[own], word[own]), deleted, 0), strict=True):
                    column.append(value)
        if types:
            for column, value in zip(rows, (None, None, 0, 0, 0.0, None, None, types), strict=True):
                column.append(value)
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.binary(), pa.binary(), pa.int64())
        return pa.table({x.split()[0]: pa.array(c, t) for x, c, t in zip(CODED.split(", "), rows, kinds, strict=True)})

    return run


def _histogram(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(1 << 22, dtype=np.int64)
    for batch in batches:
        for data in batch.column(0).to_pylist():
            code, n = np.unique(_unpacked(data), return_counts=True)
            total[code] += n
    used = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(total[used])], ["code", "n"])


def _score(weights: np.ndarray, tokens: int, types: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, 1024):
            scores = []
            for data in part.column(5).to_pylist():
                bucket, chances = estimates(*unpack_counts(data), tokens, types)
                scores.append(float(np.log10((chances * weights[bucket]).sum(axis=1)).sum()))
            yield pa.RecordBatch.from_arrays([part.column(i) for i in range(5)] + [pa.array(scores, pa.float64())], ["doc_id", "held_out", "n_tokens", "n_known", "base", "score"])

    return run


def score_texts(docs: DataFrame, block_bytes: int = BLOCK_BYTES, fan: int = FAN) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Learns from documents with crc32(doc_id) mod 10 other than 0; those with 1
    are the deleted fold for the weights. A null text is empty (one token, the
    end); a row with a null doc_id is scored but not learned from; rows are
    dealt to blocks by where they stand, so repeated rows and shared ids crowd
    no block, and count as often as they stand there; a very long text is a block of its
    own size; columns of other names are ignored; an empty table gives no
    rows."""
    fold = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS, F.lit(-1))
    rows = docs_of(docs).withColumn("fold", fold)
    size = rows.agg(F.sum(F.octet_length(F.coalesce("text", F.lit("")))).alias("n")).first()["n"] or 0
    plan = Plan(max(1, -(-size // block_bytes)), fan)
    dealt = rows.mapInArrow(_bundles(max(1, block_bytes // BUNDLES)), "bundle binary").withColumn("block", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(plan.blocks)).cast("long"))
    _, answers = exchange(dealt, plan)
    with Scratch(docs.sparkSession, "ngrams") as scratch:
        coded = scratch.put(dealt.groupBy("block").cogroup(answers.groupBy("chunk")).applyInArrow(_code(plan), CODED), "coded")
        sums = coded.agg(F.sum("types").alias("types"), F.sum(F.when(F.col("fold") > HELD_OUT, F.col("n_tokens"))).alias("tokens"), F.sum(F.when(F.col("fold") == DELETED, F.col("n_tokens"))).alias("deleted")).first()
        types, tokens, deleted = (int(v or 0) for v in sums)
        # At most one row a code, of which there are 2^22 whatever the input.
        held = coded.filter("deleted IS NOT NULL").select("deleted").mapInArrow(_histogram, "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).toPandas()
        weights = learn_weights(held["code"].to_numpy(), held["n"].to_numpy(), tokens - deleted, types)
        scored = coded.filter("counts IS NOT NULL").select("doc_id", (F.col("fold") == HELD_OUT).alias("held_out"), "n_tokens", "n_known", "base", "counts")
        out = scored.mapInArrow(_score(weights, tokens, types), "doc_id long, held_out boolean, n_tokens long, n_known long, base double, score double")
        return cut(out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(tokens).cast("long").alias("train_tokens"), (F.col("base") - F.col("n_tokens") * F.log10(F.lit(tokens + 0.1 * (types + 1)))).alias("base_score"), "score"))
