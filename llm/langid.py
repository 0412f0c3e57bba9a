"""Language identification by segmentation-marginalised unigrams.

The pieces are those of a fixed public vocabulary; each language has its own
probability for every piece, estimated by expectation-maximisation over all
segmentations of the training words. A text's likelihood sums all its
segmentations by a forward recursion. No piece crosses white space, so a text
factors into its words and each different word is summed once per task batch;
the recursions run over many words of one length at a time.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import Scratch, docs_of, slices

WORD = re.compile(r"[^\W\d_]+")
START = "▁"
#: Probability of a character that no piece covers.
UNKNOWN = 1e-8
#: Added to each expected count.
SMOOTHING = 0.01
#: Words held at once by a task, of all languages, before it works them off.
MOST_WORDS = 250_000
#: Words of a language over which a recursion runs at once.
LOT = 60_000
#: Languages a model may have: its table travels to every task.
MOST_LANGUAGES = 256
#: Places of long words whose pieces are held at once.
PLACES = 4096
_STEP = np.uint64(0x9E3779B97F4A7C15)
_ALL = (1 << 64) - 1


def default_vocabulary() -> str:
    from certscope import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _mix(codes: np.ndarray) -> np.ndarray:
    x = codes.astype(np.uint64) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


class Pieces:
    """Pieces and their beginnings by rolling hash: look-ups for whole arrays
    of substrings."""

    def __init__(self, texts: list[str]):
        self.texts = texts
        self.longest = max(map(len, texts), default=1)
        known = {t[:n]: -2 for t in texts for n in range(1, len(t))} | {t: i for i, t in enumerate(texts)}
        hashes = np.array([self._hash(t) for t in known], dtype=np.uint64)
        self.bits = 18
        self.spread = np.uint64(0xD6E8FEB86659FD93)
        slots = (hashes * self.spread) >> np.uint64(64 - self.bits)
        self.depth = int(np.bincount(slots.astype(np.int64)).max())
        self.keys = np.zeros((self.depth, 1 << self.bits), dtype=np.uint64)
        self.values = np.full((self.depth, 1 << self.bits), -1, dtype=np.int32)
        used = Counter()
        for slot, h, i in zip(slots.tolist(), hashes, known.values(), strict=True):
            self.keys[used[slot], slot], self.values[used[slot], slot] = h, i
            used[slot] += 1

    @staticmethod
    def _hash(text: str) -> int:
        h = 0
        for c in text:
            x = ord(c) * 0xBF58476D1CE4E5B9 & _ALL
            h = (h * int(_STEP) + (x ^ x >> 29)) & _ALL
        return h

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """Piece number, -2 for what only begins a piece, -1 for neither."""
        slots = ((hashes * self.spread) >> np.uint64(64 - self.bits)).astype(np.int64)
        stored = self.keys[0][slots]
        found = np.where(stored == hashes, self.values[0][slots], -1)
        for level in range(1, self.depth):  # only where the slot was taken by another
            rest = np.flatnonzero((found == -1) & (stored != 0))
            if not len(rest):
                break
            at = slots[rest]
            found[rest] = np.where(self.keys[level][at] == hashes[rest], self.values[level][at], -1)
            stored[rest] = self.keys[level][at]
        return found

    def lattice(self, codes: np.ndarray, begin: int = 0, stop: int | None = None) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """(start, length, rows, pieces) over equally long words, by start from
        ``begin`` to before ``stop``; a substring grows only while some piece
        still begins with it."""
        n, length = codes.shape
        for low in range(begin, length if stop is None else stop, PLACES):
            mixed = np.ascontiguousarray(_mix(codes[:, low : low + PLACES + self.longest]).T)
            for start in range(low, min(low + PLACES, length if stop is None else stop)):
                rows, hashes = np.arange(n), np.zeros(n, dtype=np.uint64)
                for end in range(start + 1, min(length, start + self.longest) + 1):
                    hashes = hashes * _STEP + mixed[end - 1 - low][rows]
                    found = self.find(hashes)
                    whole = np.flatnonzero(found >= 0)
                    if len(whole):
                        yield start, end - start, rows[whole], found[whole]
                    live = np.flatnonzero(found != -1)
                    if not len(live):
                        break
                    rows, hashes = rows[live], hashes[live]


@cache
def pieces_of(path: str) -> Pieces:
    """The vocabulary's pieces made of letters, with or without word start."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    texts = (model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i)))
    return Pieces([t for t in texts if t == START or WORD.fullmatch(t.removeprefix(START))])


def _by_length(words: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(positions, code points) of words of one length, word start in front."""
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    order = np.argsort(lengths, kind="stable")
    for group in np.split(order, np.flatnonzero(np.diff(lengths[order])) + 1):
        if len(group) and (size := int(lengths[group[0]])):
            for at in range(0, len(group), step := max(1, 400_000 // size)):
                part = group[at : at + step]
                codes = np.frombuffer("".join(words[i] for i in part).encode("utf-32-le"), dtype=np.uint32).reshape(len(part), size)
                yield part, np.hstack([np.full((len(part), 1), ord(START), dtype=np.uint32), codes])


#: Words up to this length (with the word start) share the work of their prefixes.
SHARED_LENGTH = 33


def word_likelihoods(words: list[str], table: Pieces, chances: np.ndarray) -> np.ndarray:
    """Natural log likelihood of each different word under each column of
    ``chances`` (pieces x languages), summed over all segmentations."""
    out = np.zeros((len(words), chances.shape[1]))
    usual = [i for i, w in enumerate(words) if len(w) < SHARED_LENGTH]
    if usual:
        out[usual] = _shared_likelihoods([words[i] for i in usual], table, chances)
    if len(usual) < len(words):
        long = [i for i, w in enumerate(words) if len(w) >= SHARED_LENGTH]
        out[long] = _long_likelihoods([words[i] for i in long], table, chances)
    return out


def _shared_likelihoods(words: list[str], table: Pieces, chances: np.ndarray) -> np.ndarray:
    """Forward sums over the prefixes of sorted words: what words have in
    common at their beginning is computed once."""
    n, width = len(words), chances.shape[1]
    order = sorted(range(n), key=words.__getitem__)
    lengths = np.fromiter((len(words[i]) for i in order), dtype=np.int64, count=n) + 1
    longest = int(lengths.max())
    text = "".join((START + words[i]).ljust(longest, "\0") for i in order)
    codes = np.frombuffer(text.encode("utf-32-le"), dtype=np.uint32).reshape(n, longest)
    mixed = np.ascontiguousarray(_mix(codes).T)
    common = np.zeros(n, dtype=np.int64)
    if n > 1:
        differ = codes[1:] != codes[:-1]
        common[1:] = np.where(differ.any(axis=1), differ.argmax(axis=1), longest)
    common[0] = -1
    # Level e: the different prefixes of e characters, by their first word.
    first, group, parent = [np.zeros(1, dtype=np.int64)], [np.zeros(n, dtype=np.int64)], [None]
    for e in range(1, longest + 1):
        begins = (lengths >= e) & (common < e)
        first.append(np.flatnonzero(begins))
        parent.append(group[-1][first[-1]])
        group.append(np.cumsum(begins) - 1)
    forward = [np.zeros((len(f), width)) for f in first]
    forward[0][:] = 1
    for start in range(longest):
        forward[start + 1] += forward[start][parent[start + 1]] * UNKNOWN
        rows = np.arange(len(first[start + 1]))
        hashes = mixed[start][first[start + 1]]
        for end in range(start + 1, longest + 1):
            found = table.find(hashes)
            whole = np.flatnonzero(found >= 0)
            if len(whole):
                at = rows[whole]
                forward[end][at] += forward[start][group[start][first[end][at]]] * chances[found[whole]]
            live = np.flatnonzero(found != -1)
            if not len(live) or end == longest:
                break
            low, high = np.searchsorted(parent[end + 1], rows[live]), np.searchsorted(parent[end + 1], rows[live], "right")
            counts = high - low
            rows = np.arange(int(counts.sum())) + np.repeat(low - np.cumsum(counts) + counts, counts)
            hashes = np.repeat(hashes[live], counts) * _STEP + mixed[end][first[end + 1][rows]]
            if not len(rows):
                break
    out = np.zeros((n, width))
    for e in range(1, longest + 1):
        here = np.flatnonzero(lengths == e)
        out[here] = forward[e][group[e][here]]
    result = np.zeros((n, width))
    result[order] = np.log(out)
    return result


def _long_likelihoods(words: list[str], table: Pieces, chances: np.ndarray) -> np.ndarray:
    """The same for words of any length, those of one length at a time. Sums
    are held for as many places as the longest piece reaches."""
    out = np.zeros((len(words), chances.shape[1]))
    around = table.longest + 1
    for part, codes in _by_length(words):
        n, length = codes.shape
        ring = np.zeros((around, n, chances.shape[1]))
        ring[0] = 1
        scale, ready = np.zeros((n, chances.shape[1])), 0

        def settle(upto: int) -> None:
            """Pass on what the places before ``upto`` hold and clear them; now
            and then bring all sums back to a normal size."""
            nonlocal ready, ring
            while ready < upto:
                ring[(ready + 1) % around] += ring[ready % around] * UNKNOWN
                ring[ready % around] = 0
                ready += 1
                if ready % 16 == 0:
                    peak = np.maximum(ring[ready % around], 1e-290)
                    ring /= peak
                    np.add(scale, np.log(peak), out=scale)

        for start, size, rows, found in table.lattice(codes):
            settle(start)
            ring[(start + size) % around, rows] += ring[start % around, rows] * chances[found]
        settle(length)
        out[part] = np.log(ring[length % around]) + scale
    return out


def expected_counts(words: list[str], weights: np.ndarray, table: Pieces, chances: np.ndarray) -> np.ndarray:
    """Expected uses of each piece over all segmentations of weighted words.

    The pieces of a long word are looked up again on the way back, some places
    at a time, so memory follows its letters and not its pieces."""
    total = np.zeros(len(table.texts))
    for part, codes in _by_length(words):
        n, length = codes.shape
        lift = np.full(n, 1e3)  # keeps the products of long words away from zero
        if length > 40:
            lift = np.exp(-word_likelihoods([words[i] for i in part], table, chances[:, None])[:, 0] / length)
        powers = lift[None, :] ** np.arange(table.longest + 1)[:, None]
        forward, back = np.zeros((length + 1, n)), np.zeros((length + 1, n))
        forward[0] = back[length] = 1
        held = list(table.lattice(codes)) if length <= PLACES else None
        ready = 0

        def settle(upto: int) -> None:
            nonlocal ready
            while ready < upto:
                forward[ready + 1] += forward[ready] * UNKNOWN * lift
                ready += 1

        for start, size, rows, found in held or table.lattice(codes):
            settle(start)
            forward[start + size, rows] += forward[start, rows] * chances[found] * powers[size, rows]
        settle(length)
        share = weights[part] / np.maximum(forward[length], 1e-300)
        for low in range((length - 1) // PLACES * PLACES, -1, -PLACES):
            high = min(low + PLACES, length)
            edges = held if held is not None else list(table.lattice(codes, low, high))
            at = len(edges) - 1
            for start in range(high - 1, low - 1, -1):
                back[start] += back[start + 1] * UNKNOWN * lift
                while at >= 0 and edges[at][0] == start:
                    _, size, rows, found = edges[at]
                    onward = back[start + size, rows] * chances[found] * powers[size, rows]
                    back[start, rows] += onward
                    total += np.bincount(found, weights=share[rows] * forward[start, rows] * onward, minlength=len(total))
                    at -= 1
    return total


def letter_runs(parts: list[str]) -> tuple[list[str], np.ndarray]:
    """All letter runs of text parts, and which part each stands in."""
    runs = [[p] if p.isalpha() else WORD.findall(p) for p in parts]
    return [w for own in runs for w in own], np.repeat(np.arange(len(runs)), [len(own) for own in runs])


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Letter runs of each language with their numbers, a lot at a time."""
    seen: dict[str, Counter] = {}

    def work_off(lang: str) -> pa.RecordBatch:
        words: Counter[str] = Counter()
        for part, n in seen.pop(lang).items():
            for word in WORD.findall(part):
                words[word] += n
        return pa.RecordBatch.from_arrays([pa.array([lang] * len(words), pa.string()), pa.array(words.keys(), pa.string()), pa.array(words.values(), pa.int64())], ["lang", "word", "n"])

    for part in slices(batches, 64):
        for text, lang in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
            seen.setdefault(lang, Counter()).update(text.lower().split())
        if sum(map(len, seen.values())) > MOST_WORDS:
            yield work_off(max(seen, key=lambda x: len(seen[x])))
    for lang in list(seen):
        yield work_off(lang)


def _expectation(path: str, model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, (langs, chances) = pieces_of(path), model.value
        totals = np.zeros((len(table.texts), len(langs)))
        held: dict[str, tuple[list[str], list[int]]] = {x: ([], []) for x in langs}

        def work_off(k: int) -> None:
            words, n = held[langs[k]]
            totals[:, k] += expected_counts(words, np.array(n, dtype=float), table, chances[:, k])
            held[langs[k]] = ([], [])

        for batch in batches:
            for lang, word, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                words, numbers = held[lang]
                words.append(word)
                numbers.append(n)
            for k, own in enumerate(langs):
                if len(held[own][0]) > LOT:
                    work_off(k)
        for k in range(len(langs)):
            work_off(k)
        for k, own in enumerate(langs):
            used = np.flatnonzero(totals[:, k])
            yield pa.RecordBatch.from_arrays([pa.array([own] * len(used), pa.string()), pa.array(used), pa.array(totals[used, k])], ["lang", "piece", "n"])

    return run


def learn(docs: DataFrame, rounds: int = 2, vocabulary: str | None = None) -> tuple[list[str], np.ndarray]:
    """(languages, probabilities: pieces x languages) from (text, lang) rows.

    Every labelled row counts: its words are summed up once by language and
    word, and each round runs over these sums. What returns to the driver is one
    number per piece and language, bounded by the fixed vocabulary and
    ``MOST_LANGUAGES``, beyond which there is an error. Rows without text or
    language teach nothing; without any the model has no language."""
    path = vocabulary or default_vocabulary()
    size = len(pieces_of(path).texts)
    rows = docs.select("text", "lang").filter("text IS NOT NULL AND lang IS NOT NULL")
    with Scratch(docs.sparkSession, "langid") as scratch:
        words = scratch.put(rows.mapInArrow(_count, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n")), "words")
        langs = sorted(r["lang"] for r in words.select("lang").distinct().limit(MOST_LANGUAGES + 1).collect())
        if len(langs) > MOST_LANGUAGES:
            raise ValueError(f"more than {MOST_LANGUAGES} languages")
        chances = np.full((size, len(langs)), 1 / size)
        for _ in range(rounds if langs else 0):
            model = docs.sparkSession.sparkContext.broadcast((langs, chances))
            sums = words.mapInArrow(_expectation(path, model), "lang string, piece long, n double").groupBy("lang", "piece").agg(F.sum("n").alias("n")).toPandas()
            counts = np.full((size, len(langs)), SMOOTHING)
            for k, lang in enumerate(langs):
                own = sums[sums["lang"] == lang]
                counts[own["piece"].to_numpy(), k] += own["n"].to_numpy()
            chances = counts / counts.sum(axis=0)
    return langs, chances


class Predictor:
    """Scores texts a batch at a time. Parts between white space are looked up;
    a new part's row is the sum over its letter runs, each scored once."""

    def __init__(self, path: str, langs: list[str], chances: np.ndarray):
        self.table, self.langs, self.chances = pieces_of(path), langs, chances
        self.forget()

    def forget(self) -> None:
        width = len(self.langs) + 1  # likelihoods, then whether it has a letter
        self.rows, self.known = self.Rows(), np.zeros((0, width))
        self.words: dict[str, int] = {}
        self.values = np.zeros((0, width))

    class Rows(dict):
        """Row of each part; new parts queue up."""

        def __init__(self):
            super().__init__()
            self.new: list[str] = []

        def __missing__(self, part: str) -> int:
            self[part] = at = len(self)
            self.new.append(part)
            return at

    def _learn_new_parts(self) -> None:
        words, owner = letter_runs(self.rows.new)
        before = len(self.words)
        place = np.fromiter((self.words.setdefault(w, len(self.words)) for w in words), dtype=np.int64, count=len(words))
        fresh = list(self.words)[before:]
        self.values = np.vstack([self.values, np.column_stack([word_likelihoods(fresh, self.table, self.chances), [any(map(str.isalpha, w)) for w in fresh]])])
        values = self.values[place]
        self.known = np.vstack([self.known, np.column_stack([np.bincount(owner, weights=values[:, k], minlength=len(self.rows.new)) for k in range(values.shape[1])])])
        self.rows.new = []

    def __call__(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(best language's number, its posterior, whether there is one)."""
        if len(self.rows) > MOST_WORDS:
            self.forget()
        ids = [np.fromiter(map(self.rows.__getitem__, t.lower().split() if t else ()), dtype=np.int64) for t in texts]
        self._learn_new_parts()
        sums = np.stack([self.known[own].sum(axis=0) for own in ids]) if ids else np.zeros((0, len(self.langs) + 1))
        sums, sure = sums[:, :-1], (sums[:, -1] > 0) & bool(self.langs)
        if not self.langs:
            return np.zeros(len(ids), dtype=int), np.zeros(len(ids)), sure
        posterior = 1 / np.exp(sums - sums.max(axis=1, keepdims=True)).sum(axis=1)
        return sums.argmax(axis=1), np.where(sure, posterior, 0.0), sure


def _predict(path: str, model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        langs = model.value[0]
        predictor = Predictor(path, *model.value)
        for part in slices(batches, 256):
            best, posterior, sure = predictor(part.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([langs[b] if ok else "und" for b, ok in zip(best, sure, strict=True)], pa.string()), pa.array(posterior)], ["doc_id", "lang_pred", "score"])

    return run


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], vocabulary: str | None = None) -> DataFrame:
    """doc_id, lang_pred, score (posterior of the predicted language).

    ``und`` with score 0 where the text is null, has no letter, or nothing was
    learned; equal likelihoods go to the first language by name. A very long
    text is scored whole, one at a time; repeated rows stay repeated; an empty
    table gives no rows."""
    path = vocabulary or default_vocabulary()
    return docs_of(docs).mapInArrow(_predict(path, docs.sparkSession.sparkContext.broadcast(model)), "doc_id long, lang_pred string, score double")


def held_out(doc_id="doc_id", folds: int = 4, fold: int = 2):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % folds == fold, F.lit(False))


def identify(docs: DataFrame, rounds: int = 2) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every document; learned from the
    labelled rows that are not held out. Extra columns are ignored."""
    model = learn(docs.filter(~held_out()), rounds)
    return predict(docs, model).select("doc_id", held_out().alias("held_out"), "lang_pred", F.round("score", 6).alias("score"))


def keep_identified(docs: DataFrame, least: float = 0.5) -> DataFrame:
    """The rows of ``docs``, all columns, whose language is found with a
    posterior of at least ``least``. Rows are judged where they are read, so
    nothing is shuffled for it. Null texts and texts without a letter go; of
    repeated rows all stay or all go; an empty table gives no rows."""
    path = default_vocabulary()
    model = docs.sparkSession.sparkContext.broadcast(learn(docs.filter(~held_out())))
    text = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        predictor = Predictor(path, *model.value)
        for part in slices(batches, 256):
            _, posterior, sure = predictor(part.column(text).to_pylist())
            yield part.filter(pa.array(sure & (posterior >= least)))

    return docs.mapInArrow(run, docs.schema)
