from __future__ import annotations

import hashlib
import math
import random
import zlib
from collections import Counter

import numpy as np
from certscope import _tokenizer_assets
import pytest
import tiktoken
from pyspark.sql import functions as F

from llm import bpe, langid, ngram
from llm.common import table
from tests.llm.helpers import SF, awkward, awkward_rows, empty


def brute_segmentations(word, chances, k):
    """(likelihood, pieces) of every segmentation."""
    word, out = langid.START + word, []

    def go(i, p, used):
        if i == len(word):
            out.append((p, used))
            return
        for n in range(1, 6):
            piece = word[i : i + n]
            if len(piece) == n and piece in chances:
                go(i + n, p * chances[piece][k], [*used, piece])
        go(i + 1, p * langid.UNKNOWN, used)

    go(0, 1.0, [])
    return out


@pytest.fixture(scope="module")
def small():
    table_ = langid.Pieces(["▁", "a", "b", "ab", "▁a", "ba", "▁ab", "abab"])
    chances = np.random.default_rng(1).random((8, 2))
    return table_, chances / chances.sum(axis=0)


def test_forward_sums_all_segmentations(small):
    pieces, chances = small
    by_text = dict(zip(pieces.texts, chances, strict=True))
    words = ["ab", "aba", "bxab", "ababab", "x", "bb"]
    got = langid.word_likelihoods(words, pieces, chances)
    for i, w in enumerate(words):
        for k in range(2):
            assert got[i, k] == pytest.approx(math.log(sum(p for p, _ in brute_segmentations(w, by_text, k))))


def test_expected_counts_equal_brute_force(small):
    pieces, chances = small
    by_text = dict(zip(pieces.texts, chances, strict=True))
    words, weights = ["ab", "aba", "bxab", "ababab"], np.array([1.0, 2.0, 3.0, 0.5])
    want = np.zeros(len(pieces.texts))
    for w, n in zip(words, weights, strict=True):
        every = brute_segmentations(w, by_text, 0)
        total = sum(p for p, _ in every)
        for p, used in every:
            for u in used:
                want[pieces.texts.index(u)] += n * p / total
    assert np.allclose(langid.expected_counts(words, weights, pieces, chances[:, 0]), want)


def test_very_long_word_stays_finite(small):
    pieces, chances = small
    assert np.isfinite(langid.word_likelihoods(["ab" * 4000], pieces, chances)).all()
    counts = langid.expected_counts(["ab" * 300], np.ones(1), pieces, chances[:, 0])
    assert counts @ np.array([len(t) for t in pieces.texts]) == pytest.approx(601, abs=1e-3)


def test_held_out_accuracy(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    rows = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out").collect()
    assert len(rows) > 200
    assert sum(r["lang"] == r["lang_pred"] for r in rows) / len(rows) > 0.99


def test_language_awkward_rows(spark):
    got = {r["doc_id"]: r for r in langid.identify(awkward(spark)).collect()}
    assert langid.identify(awkward(spark)).count() == len(awkward_rows())
    for i in (3, 4, 5, 6):
        assert (got[i]["lang_pred"], got[i]["score"]) == ("und", 0.0)
    assert got[0]["lang_pred"] == "en" and not got[None]["held_out"]
    assert langid.identify(empty(spark)).count() == 0
    assert {r["doc_id"] for r in langid.keep_identified(awkward(spark)).collect()}.isdisjoint({3, 4, 5, 6})


def test_prediction_ignores_labels(spark):
    docs = table(spark, SF, "documents")
    model = langid.learn(docs.filter(~langid.held_out()))
    a = langid.predict(docs, model).orderBy("doc_id").collect()
    b = langid.predict(docs.withColumn("lang", F.lit("xx")).withColumn("source", F.lit("yy")), model).orderBy("doc_id").collect()
    assert a == b


@pytest.fixture(scope="module")
def coders():
    own = bpe.Encoder(bpe.default_ranks())
    return own, tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=own.ranks, special_tokens={})


def test_bpe_equals_library(coders):
    own, library = coders
    r = random.Random(2)
    alphabet = ["a", "e", "th", "in", "er", "é", " ", "\n", "1", "9", "##", "日本", " ", "x" * 5, "'s", "<|endoftext|>"]
    for _ in range(2000):
        text = "".join(r.choice(alphabet) for _ in range(r.randint(0, 60)))
        ids = own.encode(text)
        assert ids == library.encode_ordinary(text)
        assert own.decode(ids) == text.encode()


@pytest.mark.parametrize("text", ["a" * 30_000, "abc" * 9_000, "theer" * 5_000])
def test_bpe_very_long_pretokens(coders, text):
    own, library = coders
    assert own.encode(text) == library.encode_ordinary(text)


def test_bpe_query_and_round_trip(spark, coders):
    _, library = coders
    got = sorted(map(tuple, bpe.encode_digests(awkward(spark)).collect()), key=str)
    want = []
    for r in awkward_rows():
        ids = library.encode_ordinary(r[1] or "")
        want.append((r[0], len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r[1] or "").encode()).hexdigest()))
    assert got == sorted(want, key=str)
    back = bpe.decode(bpe.encode(awkward(spark))).collect()
    assert Counter((r["doc_id"], r["text"]) for r in back) == Counter((r[0], r[1] or "") for r in awkward_rows())
    assert bpe.encode_digests(empty(spark)).count() == 0


END = object()


class BruteModel:
    """The model from plain dictionaries, without the code under test."""

    def __init__(self, rows):
        self.rows = rows
        self.tokens = [[*(t or "").encode().lower().split(), END] for _, t in rows]
        self.folds = [-1 if i is None else zlib.crc32(str(i).encode()) % 10 for i, _ in rows]
        self.one, self.two, lesser_one, lesser_two = Counter(), Counter(), Counter(), Counter()
        for v, f in zip(self.tokens, self.folds, strict=True):
            for a, b in zip([None, *v], v, strict=False) if f > 0 else ():
                for one, two, counts in ((self.one, self.two, True), (lesser_one, lesser_two, f != 1)):
                    if counts:
                        one[b] += 1
                        two[a, b] += 1
                        one[None] += a is None
        self.n = sum(c for w, c in self.one.items() if w is not None)
        self.types = sum(c > 0 for w, c in self.one.items() if w is not None)
        lesser_n = sum(c for w, c in lesser_one.items() if w is not None)
        held = Counter()
        for v, f in zip(self.tokens, self.folds, strict=True):
            for a, b in zip([None, *v], v, strict=False) if f == 1 else ():
                held[self.bucket(lesser_one[a]), self.step(lesser_two[a, b] and lesser_one[a] / lesser_two[a, b]), self.step(lesser_one[b])] += 1
        self.every = self.fit(held, lesser_n)
        self.weights = {b: self.fit({k: n for k, n in held.items() if k[0] == b}, lesser_n) for b in {k[0] for k in held}}

    @staticmethod
    def bucket(n):
        return n.bit_length()

    @staticmethod
    def step(x):
        """Sixths of an octave, as the fit of weights rounds them; None for zero."""
        return round(6 * math.log2(x)) if x else None

    def fit(self, held, n):
        mix = [1 / 3] * 3
        for _ in range(40 if held else 0):
            total = [0.0] * 3
            for (_, ratio, count), times in held.items():
                parts = [0.0 if ratio is None else 2 ** (-ratio / 6), 0.0 if count is None else min(2 ** (count / 6) / max(n, 1), 1.0), 1 / (self.types + 1)]
                parts = [m * p for m, p in zip(mix, parts, strict=True)]
                total = [t + times * p / sum(parts) for t, p in zip(total, parts, strict=True)]
            mix = [max(t / sum(held.values()), 1e-9) for t in total]
            mix = [m / sum(mix) for m in mix]
        return mix

    def mix(self, a):
        b = self.bucket(self.one[a])
        w = self.weights.get(b, self.every)
        return [0.0, *(x / (w[1] + w[2]) for x in w[1:])] if b == 0 else w

    def probability(self, a, b):
        w = self.mix(a)
        return w[0] * (self.two[a, b] / self.one[a] if self.one[a] else 0) + w[1] * self.one[b] / max(self.n, 1) + w[2] / (self.types + 1)

    def scores(self):
        out = []
        for (i, _), v, f in zip(self.rows, self.tokens, self.folds, strict=True):
            base = sum(math.log10((self.one[w] + 0.1) / (self.n + 0.1 * (self.types + 1))) for w in v)
            score = sum(math.log10(self.probability(a, b)) for a, b in zip([None, *v], v, strict=False))
            out.append((i, f == 0, len(v), sum(self.one[w] > 0 for w in v), self.n, base, score))
        return out


def brute_model(rows):
    return BruteModel(rows).scores()


def test_probabilities_sum_to_one(spark):
    """Over all words and one unknown, after any context, in the brute model
    that the operator's scores are held against."""
    model = BruteModel([(r["doc_id"], r["text"]) for r in table(spark, SF, "documents").select("doc_id", "text").collect()])
    words = [w for w, c in model.one.items() if w is not None and c]
    seen = sorted((w for w in words if w is not END), key=lambda w: model.one[w])
    for context in (None, b"never seen", seen[0], seen[len(seen) // 2], seen[-1]):
        assert sum(model.probability(context, w) for w in words) + model.probability(context, b"unknown") == pytest.approx(1)


@pytest.mark.parametrize("fan", [2, 5])
def test_statements_grow_with_the_blocks(spark, fan):
    """Rows of every step are at most the fan a block, over four sizes."""
    docs = table(spark, SF, "documents").select("doc_id", "text").withColumn("fold", F.lit(2))
    for blocks in (4, 8, 16, 32):
        plan = ngram.Plan(blocks, fan)
        assert plan.fan <= fan and blocks <= plan.ranges
        parcels, answers = ngram.exchange(docs.withColumn("block", F.col("doc_id") % blocks), plan)
        assert parcels.count() <= fan * blocks * fan and answers.count() <= fan * blocks


@pytest.mark.parametrize(("block_bytes", "fan"), [(20_000, 256), (20_000, 3), (1 << 23, 256)])
def test_scores_equal_brute_force(spark, block_bytes, fan):
    docs = table(spark, SF, "documents")
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    want = {r[0]: r for r in brute_model(rows)}
    for r in ngram.score_texts(docs, block_bytes, fan).collect():
        assert tuple(r)[:5] == want[r["doc_id"]][:5]
        assert tuple(r)[5:] == pytest.approx(want[r["doc_id"]][5:], rel=1e-9)


def test_mixture_beats_base_on_held_out_texts(spark):
    rows = ngram.score_texts(table(spark, "/root/testdata/sf0.01", "documents")).filter("held_out").collect()
    assert sum(r["score"] for r in rows) > sum(r["base_score"] for r in rows)


def test_scores_awkward_rows(spark):
    rows = [r[:2] for r in awkward_rows()]
    got = sorted(map(tuple, ngram.score_texts(awkward(spark)).collect()), key=str)
    want = sorted(brute_model(rows), key=str)
    assert [g[:5] for g in got] == [w[:5] for w in want]
    assert np.allclose([g[5:] for g in got], [w[5:] for w in want])
    assert ngram.score_texts(empty(spark)).count() == 0


def test_counts_survive_packing():
    rng = np.random.default_rng(0)
    counts = [rng.integers(0, 10**k, 1000) for k in (9, 3, 13)]
    assert sorted(zip(*(c.tolist() for c in counts), strict=True)) == sorted(zip(*(c.tolist() for c in ngram.unpack_counts(ngram.pack_counts(*counts))), strict=True))


def test_rows_of_one_id_are_dealt_to_many_blocks(spark):
    docs = spark.range(400).selectExpr("5L AS doc_id", "concat('word', id % 7, ' and more words of it') AS text")
    got = ngram.score_texts(docs, 1000)
    assert got.count() == 400
    assert got.select("score").distinct().count() == 2  # words are there 57 or 58 times


def test_texts_travel_to_their_blocks_compressed(spark, monkeypatch):
    """What is dealt to blocks holds every row, in less than half its bytes;
    row by row, texts were dealt as they stood."""
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    exchange, dealt = ngram.exchange, []
    monkeypatch.setattr(ngram, "exchange", lambda rows, plan: (dealt.append(rows.toArrow()), exchange(rows, plan))[1])
    assert ngram.score_texts(docs).count() == docs.count()
    want = docs.select("doc_id", "text").toArrow()
    assert 2 * dealt[0].nbytes < want.nbytes
    assert sorted(ngram._unbundled(dealt[0]).select(["doc_id", "text"]).to_pylist(), key=str) == sorted(want.to_pylist(), key=str)


def test_long_training_word_takes_bounded_memory(small):
    """Ways forward and back in blocks of places give the same sums."""
    import tracemalloc

    pieces, chances = small
    word = "ab" * 10_000
    tracemalloc.start()
    counts = langid.expected_counts([word], np.ones(1), pieces, chances[:, 0])
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert counts @ np.array([len(t) for t in pieces.texts]) == pytest.approx(20_001, rel=1e-4) and most < 30e6
