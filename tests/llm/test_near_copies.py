from __future__ import annotations

import random

import pytest

import corpus_pipeline
from llm import near_copies
from llm.common import table
from tests.llm.helpers import SF, awkward, empty


def brute_near(rows):
    """doc_id -> smallest doc_id reachable over similarities of 0.8 and more."""
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(len(w) - 4, 1 if w else 0))}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in sets:
        for j in sets:
            if i < j and (sets[i] == sets[j] or 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i: find(i) for i in sets}


def test_near_copies_equal_brute_force(spark):
    docs = table(spark, SF, "documents")
    want = brute_near([(r["doc_id"], r["text"]) for r in docs.collect()])
    assert dict(map(tuple, near_copies.near_copies(docs).collect())) == want
    left = {r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, SF).collect()}
    assert left == {i for i, c in want.items() if i == c}


@pytest.mark.parametrize(("most", "block"), [(2, 3), (16, 1024)])
def test_planted_near_copies_and_crowded_shingles(spark, monkeypatch, most, block):
    """Edited copies of all lengths around 0.8, a chain, one very common line."""
    monkeypatch.setattr(near_copies, "MOST_PAIRED", most)
    monkeypatch.setattr(near_copies, "BLOCK", block)
    r = random.Random(4)
    words = lambda n: [f"w{r.randrange(100_000)}" for _ in range(n)]
    line, rows = words(12), []
    for n in (1, 3, 6, 20, 60, 150):
        base = words(n)
        for edits in (0, 1, 1, 2, 3, 4, 6):
            copy = base[:]
            for k in r.sample(range(n), min(edits, n)):
                copy[k] = f"e{r.randrange(1000)}"
            rows.append(copy)
    group = words(60)
    for _ in range(60):
        copy = group[:]
        copy[r.randrange(60)] = f"e{r.randrange(1000)}"
        copy[r.randrange(60)] = f"e{r.randrange(1000)}"
        rows.append(copy)
    rows += [line + words(r.randrange(40)) for _ in range(40)]
    docs = [(i, " ".join(t)) for i, t in enumerate(rows)]
    want = brute_near(docs)
    assert 0 < sum(i != c for i, c in want.items()) < len(docs)
    assert dict(map(tuple, near_copies.near_copies(spark.createDataFrame(docs, "doc_id long, text string")).collect())) == want


def test_near_copies_awkward_rows(spark):
    left = near_copies.drop_near_copies(awkward(spark))
    assert left.columns == awkward(spark).columns
    # One of the three rows without words, of the two proses (and the repeated row), of the two long texts.
    assert sorted(r["doc_id"] if r["doc_id"] is not None else -1 for r in left.collect()) == [-1, 0, 3, 6, 7, 8, 9, 10, 12, 13, 14]
    assert near_copies.near_copies(empty(spark)).count() == 0


def test_counts_never_say_less_than_is_common():
    import numpy as np

    rng = np.random.default_rng(2)
    for _ in range(300):
        both = rng.integers(0, 1 << 63, rng.integers(0, 400), dtype=np.uint64)
        x = np.unique(np.concatenate([both, rng.integers(0, 1 << 63, rng.integers(1, 300), dtype=np.uint64)]))
        y = np.unique(np.concatenate([both, rng.integers(0, 1 << 63, rng.integers(1, 300), dtype=np.uint64)]))
        most = near_copies.most_common(np.frombuffer(near_copies.counts(x), np.uint8), np.frombuffer(near_copies.counts(y), np.uint8), len(x), len(y))
        assert most >= len(np.intersect1d(x, y))
    crowded = np.arange(2000, dtype=np.uint64) << np.uint64(50)
    assert near_copies.most_common(np.frombuffer(near_copies.counts(crowded), np.uint8), np.frombuffer(near_copies.counts(crowded[:1500]), np.uint8), 2000, 1500) >= 1500


def test_rows_that_share_or_lack_a_doc_id(spark):
    """Every different text stays once; the smallest named doc_id is kept."""
    base = " ".join(f"w{i}" for i in range(60))
    near = base + " end"
    rows = [(5, base), (5, "a text of its own that no other row has"), (9, near), (None, near), (None, "one more text without an id"), (7, ""), (7, None)]
    left = near_copies.drop_near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(map(str, map(tuple, left))) == sorted(map(str, [(5, base), (5, "a text of its own that no other row has"), (None, "one more text without an id"), (7, "")]))


def test_near_copies_go_through_fingerprints_first(spark, monkeypatch):
    """The SimHash operator names pairs; whole sets decide on what it links."""
    words = [f"w{i}" for i in range(3000)]
    edited = words[:]
    edited[700] = "other"
    rows = [(1, " ".join(words)), (2, " ".join(edited)), (3, " ".join(reversed(words)))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    named = []
    pairs = near_copies.print_pairs
    monkeypatch.setattr(near_copies, "print_pairs", lambda d: (named.extend(map(tuple, pairs(d).collect())), pairs(d))[1])
    found = dict(map(tuple, near_copies.near_copies(docs).collect()))
    assert found == brute_near(rows) == {1: 1, 2: 1, 3: 3}
    assert (1, 2) in named

    false = spark.createDataFrame([(1, 3)], "a long, b long")
    monkeypatch.setattr(near_copies, "print_pairs", lambda d: false)
    assert dict(map(tuple, near_copies.near_copies(docs).collect())) == found


def test_checkpoints_carry_no_estimates_on(spark):
    """Estimated sizes multiply at each join: a dozen rounds over a long chain
    made numbers of thousands of digits, and near_dedup's chain far longer ones."""
    from llm.graph import components

    found = components(spark.createDataFrame([(i, i + 1) for i in range(300)], "a long, b long"))
    assert {tuple(r) for r in found.collect()} == {(i, 0) for i in range(301)}
    plan = found._jdf.queryExecution().optimizedPlan()
    assert len(plan.stats().simpleString()) < 200


def test_long_sets_travel_whole_only_where_their_own_counts_pass(spark, monkeypatch):
    """Long texts that share two fifths meet in blocks and pass the short
    counts; none of them is a near copy, so no whole set is asked for."""
    r = random.Random(7)
    words = lambda n: [f"w{r.randrange(10_000_000)}" for _ in range(n)]
    both, rows = words(1200), []
    for i in range(6):
        rows.append((i, " ".join(both + words(1800))))
    asked = []
    plain = near_copies.small_or_plain
    monkeypatch.setattr(near_copies, "small_or_plain", lambda ids: (asked.append(ids.count()), plain(ids))[1])
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert dict(map(tuple, near_copies.near_copies(docs).collect())) == {i: i for i in range(6)}
    assert 6 in asked and asked[-1] == 0


def test_blocks_link_roots(spark, monkeypatch):
    """What leaders have joined is one node for the blocks, however many links
    lead there."""
    r = random.Random(9)
    base, rows = [f"w{i}" for i in range(200)], []
    for i in range(30):
        copy = base[:]
        for k in r.sample(range(200), 2):
            copy[k] = f"e{r.randrange(100_000)}"
        rows.append((i, " ".join(copy)))
    star = spark.createDataFrame([(0, i) for i in range(1, 15)], "a long, b long")
    monkeypatch.setattr(near_copies, "leader_pairs", lambda members, once: star)
    monkeypatch.setattr(near_copies, "print_pairs", lambda docs: star)
    given = []
    plain = near_copies.components
    monkeypatch.setattr(near_copies, "components", lambda edges, rounds=None: (given.append({(x.a, x.b) for x in edges.collect()}), plain(edges, rounds))[1])
    found = dict(map(tuple, near_copies.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    assert found == brute_near(rows) == {i: 0 for i in range(30)}
    led, both = given[-2], given[-1]
    assert led == {(0, i) for i in range(1, 15)} and both > led
    assert all(end == 0 or end >= 15 for link in both - led for end in link)


def test_a_link_settles_all_pairs_of_its_roots(spark, monkeypatch):
    """Two groups of 20 near copies that a leader each has joined already: one
    of their 400 pairs is enough, the other sets do not travel."""
    r = random.Random(13)
    base, rows = [f"w{i}" for i in range(200)], []
    for i in range(40):
        copy = base[:]
        copy[r.randrange(200)] = f"e{i}"
        rows.append((i, " ".join(copy)))
    stars = spark.createDataFrame([(20 * (i // 20), i) for i in range(40) if i % 20], "a long, b long")
    monkeypatch.setattr(near_copies, "leader_pairs", lambda members, once: stars)
    monkeypatch.setattr(near_copies, "print_pairs", lambda docs: stars)
    asked = []
    plain = near_copies.small_or_plain
    monkeypatch.setattr(near_copies, "small_or_plain", lambda ids: (asked.append(ids.count()), plain(ids))[1])
    found = dict(map(tuple, near_copies.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    assert found == brute_near(rows) == {i: 0 for i in range(40)}
    assert asked[-1] == 2


@pytest.mark.parametrize("parts", [(1, 16, 256, None), (1, None), (1, 2, None)])
def test_pairs_of_roots_that_stay_apart_are_all_compared(spark, monkeypatch, parts):
    """The pair of two roots that may have most in common is no link, one that
    may have less is; and two roots have many pairs and no link."""
    r = random.Random(21)
    words = lambda n: [f"w{r.randrange(10_000_000)}" for _ in range(n)]
    chain = lambda n: [f"c{r.randrange(10_000_000)}" for _ in range(n)]
    both, short = words(1500), words(54)
    rows = [(0, short), (1, both + words(1500)), (2, short[:49] + chain(5)), (3, both + words(1500))]
    other = words(200)
    for side in range(2):
        for i in range(8):
            copy = other[:]
            for k in range(side * 100 + 2, side * 100 + 16, 5):
                copy[k] = f"s{side}"
            copy[60 + side] = f"i{i}"
            rows.append((10 + 10 * side + i, copy))
    rows = [(i, " ".join(t)) for i, t in rows]
    monkeypatch.setattr(near_copies, "PARTS", parts)
    left = []
    plain = near_copies.further_pairs

    def further(*given):
        rest = near_copies.cut(plain(*given))
        left.append({(x.a, x.b) for x in rest.collect()})
        return rest

    monkeypatch.setattr(near_copies, "further_pairs", further)
    stars = spark.createDataFrame([(0, 1), (2, 3)], "a long, b long")
    real = near_copies.components
    monkeypatch.setattr(near_copies, "components", lambda edges, rounds=None: real(edges.unionByName(stars), rounds))
    found = dict(map(tuple, near_copies.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    brute = brute_near(rows)
    assert brute[2] == 0 and found == brute | {1: 0, 3: 0}
    assert (0, 2) in left[0]
