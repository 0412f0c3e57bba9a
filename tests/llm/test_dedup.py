from __future__ import annotations

import hashlib
import random
from collections import defaultdict

import numpy as np
import pytest
import xxhash

from llm import exact_dedup, simhash, substring_dedup
from llm.common import table
from tests.llm.helpers import SF, awkward, awkward_rows, empty


def ascii_lower(text):
    return (text or "").encode().lower()


def brute_exact(rows):
    groups = defaultdict(list)
    for doc_id, text in rows:
        groups[ascii_lower(text)].append(doc_id)
    out = []
    for text, ids in groups.items():
        keep = max((i for i in ids if i is not None), default=None)
        out += [(i, keep, len(ids), i == keep, hashlib.sha256(text).hexdigest()) for i in ids]
    return sorted(out, key=str)


@pytest.mark.parametrize("bits", [1, 3])
def test_exact_groups_equal_brute_force(spark, bits):
    got = exact_dedup.exact_groups(awkward(spark).repartition(9), fan_in_bits=bits).collect()
    assert sorted(map(tuple, got), key=str) == brute_exact([r[:2] for r in awkward_rows()])


def test_exact_keeps_smallest_when_asked(spark):
    got = exact_dedup.exact_groups(awkward(spark), keep="min").filter("doc_id = 2").first()
    assert (got["keep_id"], got["kept"], got["group_size"]) == (0, False, 4)


def test_exact_empty_table_and_drop(spark):
    assert exact_dedup.exact_groups(empty(spark)).count() == 0
    left = exact_dedup.drop_exact_copies(awkward(spark))
    assert set(left.columns) == set(awkward(spark).columns)
    assert {1, 0} & {r["doc_id"] for r in left.collect()} == set()


def test_exact_rows_that_share_or_lack_a_doc_id(spark):
    """No text is lost, whatever the ids; of each text exactly one row stays."""
    rows = [(5, "a"), (5, "unique"), (9, "A"), (None, "a"), (None, "alone"), (9, "a"), (7, ""), (7, None), (None, "b"), (None, "B")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    left = [tuple(r) for r in exact_dedup.drop_exact_copies(docs).collect()]
    assert sorted((ascii_lower(t), i) for i, t in left if i is not None) == [(b"", 7), (b"a", 9), (b"unique", 5)]
    assert sorted(ascii_lower(t) for i, t in left if i is None) == [b"alone", b"b"]
    left = [tuple(r) for r in exact_dedup.drop_exact_copies(docs, keep="min").collect()]
    assert sorted((ascii_lower(t), i) for i, t in left if i is not None) == [(b"", 7), (b"a", 5), (b"unique", 5)]


def test_exact_rounds_merge_sorted_runs(spark):
    """Each round sorts its ranges and melts neighbours without hashing."""
    rows = spark.range(100).selectExpr("id", "unhex(sha2(cast(id % 7 as string), 256)) AS digest", "id % 7 AS second", "1L AS n_bytes", "cast(id % 20 as int) AS run")
    out = exact_dedup.merge_runs(rows, 20, "max", 1)
    assert sorted((r["keep_id"], r["group_size"]) for r in out.collect()) == sorted((max(i for i in range(100) if i % 7 == k), sum(i % 7 == k for i in range(100))) for k in range(7))
    level = rows.repartitionByRange(3, "run", "digest").sortWithinPartitions("run", *exact_dedup.SAME)
    from pyspark.sql import functions as F

    plan = level.groupBy("run", *exact_dedup.SAME).agg(F.max(F.struct("id")).alias("k"))._jdf.queryExecution().executedPlan().toString()
    assert "SortAggregate" in plan and "HashAggregate" not in plan and plan.count("Exchange") == 1


def brute_fingerprint(text):
    words = ascii_lower(text).split()
    if not words:
        return 0
    shingles = [b" ".join(words)] if len(words) < 3 else [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)]
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(prints):
    """prints: (doc_id, fingerprint) -> component of each row."""
    values = sorted({p for _, p in prints})
    least = {v: min((d for d, p in prints if p == v and d is not None), default=None) for v in values}
    parent = {v: v for v in values}

    def find(v):
        while parent[v] != v:
            v = parent[v]
        return v

    for i, v in enumerate(values):
        for w in values[i + 1 :]:
            if (v ^ w).bit_count() <= 2:
                parent[find(w)] = find(v)
    members = defaultdict(list)
    for v in values:
        members[find(v)].append(v)
    name = {v: min((least[w] for w in members[find(v)] if least[w] is not None), default=None) for v in values}
    return {(d, f"{p:016x}", name[p]) for d, p in prints}


def test_simhash_equals_brute_force(spark):
    docs = table(spark, SF, "documents")
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    got = {tuple(r) for r in simhash.near_duplicates(docs).collect()}
    assert got == brute_components([(i, brute_fingerprint(t)) for i, t in rows])


def test_simhash_awkward_rows(spark):
    got = {tuple(r) for r in simhash.near_duplicates(awkward(spark)).collect()}
    assert got == brute_components([(r[0], brute_fingerprint(r[1])) for r in awkward_rows()])
    assert simhash.near_duplicates(empty(spark)).count() == 0


def test_golay_keys_meet_within_two_bits():
    rng = np.random.default_rng(1)
    v = rng.integers(0, 1 << 23, 4000)
    i, j = rng.integers(0, 23, 4000), rng.integers(0, 23, 4000)
    w = np.where(i == j, v ^ (1 << i), v ^ (1 << i) ^ (1 << j))
    keys = []
    for words in (v, w):
        rows, index = simhash.golay_keys(words)
        own = defaultdict(set)
        for r, k in zip(rows.tolist(), index.tolist(), strict=True):
            own[r].add(k)
        keys.append(own)
        assert set(map(len, own.values())) <= {1, 6}
    assert all(keys[0][r] & keys[1][r] for r in range(4000))


@pytest.mark.parametrize("most", [2, 32])
def test_crowded_keys_lose_no_link(spark, most):
    """Very many fingerprints around one centre, with the limit low and high."""
    r = random.Random(3)
    centre = r.getrandbits(64)
    values = {centre ^ sum(1 << b for b in r.sample(range(64), r.randint(0, 3))) for _ in range(400)} | {r.getrandbits(64) for _ in range(50)}
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    prints = spark.createDataFrame([(v,) for v in signed], "fp long")
    edges = {frozenset(map(int, e)) for e in simhash.close_pairs(prints, most).collect()}
    assert all((a ^ b).bit_count() <= 2 or ((a ^ b) & (1 << 64) - 1).bit_count() <= 2 for a, b in map(tuple, edges))
    parent = {v: v for v in signed}

    def find(v):
        while parent[v] != v:
            v = parent[v]
        return v

    for a, b in map(tuple, edges):
        parent[find(a)] = find(b)
    for i, v in enumerate(signed):
        for w in signed[i + 1 :]:
            if ((v ^ w) & (1 << 64) - 1).bit_count() <= 2:
                assert find(v) == find(w)


def brute_spans(rows, window=50):
    first, words = {}, {}
    for i, t in rows:
        words[i] = (t or "").encode().split()
    for i in sorted(words):
        for j in range(len(words[i]) - window + 1):
            first.setdefault(tuple(words[i][j : j + window]), i)
    out = set()
    for i, w in words.items():
        gone = [False] * len(w)
        for j in range(len(w) - window + 1):
            if first[tuple(w[j : j + window])] < i:
                gone[j : j + window] = [True] * window
        kept = [x for x, g in zip(w, gone, strict=True) if not g]
        out.add((i, len(w), sum(gone), hashlib.sha256(b" ".join(kept)).hexdigest()))
    return out


def spans_of(spark, docs):
    return {(r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring_dedup.remove_repeats(docs).collect()}


def test_substrings_equal_brute_force(spark):
    docs = table(spark, SF, "documents")
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    assert spans_of(spark, docs) == brute_spans(rows)


def test_substrings_planted(spark):
    """Shared passages at other places, edits inside them, periodic words."""
    r = random.Random(8)
    word = lambda: f"w{r.randrange(100_000)}"
    passage = [word() for _ in range(160)]
    rows = [(i, " ".join([word() for _ in range(r.randrange(80))] + passage[r.randrange(40) : 160 - r.randrange(40)] + [word() for _ in range(r.randrange(80))])) for i in range(25)]
    edited = passage[:]
    edited[77] = "edit"
    rows += [(100, " ".join(edited)), (101, " ".join(passage[:50])), (102, " ".join(passage[:49])), (103, "a b " * 60), (104, "b a " * 90), (105, "a " * 70), (106, "a " * 51)]
    assert spans_of(spark, spark.createDataFrame(rows, "doc_id long, text string")) == brute_spans(rows)


def test_substrings_awkward_rows(spark):
    got = spans_of(spark, awkward(spark))
    want = brute_spans([r[:2] for r in awkward_rows()[:15]])
    assert want <= got and {g[0] for g in got - want} == {None}
    assert substring_dedup.remove_repeats(awkward(spark)).count() == len(awkward_rows())
    assert substring_dedup.remove_repeats(empty(spark)).count() == 0
    out = substring_dedup.without_repeats(awkward(spark))
    assert out.columns == awkward(spark).columns and out.count() == len(awkward_rows())


def test_substrings_repeated_inside_one_document(spark):
    """A passage of a smaller document stands in every repeat of a section."""
    r = random.Random(11)
    part = lambda n: [f"w{r.randrange(100_000)}" for _ in range(n)]
    a, b, c, d, p = part(30), part(30), part(30), part(30), part(120)
    rows = [(1, a + p + b), (2, (c + p + d) * 2), (3, c + p + d), (4, (d + p[:60]) * 3)]
    rows = [(i, " ".join(w)) for i, w in rows]
    assert spans_of(spark, spark.createDataFrame(rows, "doc_id long, text string")) == brute_spans(rows)


def test_substrings_rows_that_share_or_lack_a_doc_id(spark):
    """Rows of one doc_id are texts of their own and lose nothing to each
    other; spans of one are never cut out of the other."""
    r = random.Random(12)
    part = lambda n: [f"w{r.randrange(100_000)}" for _ in range(n)]
    p, q = part(160), part(400)
    edited = p[:]
    edited[80] = "edit"
    rows = [(1, p), (2, part(20) + p), (2, q), (2, part(10) + edited + part(5)), (3, q[:100]), (3, q[:100]), (None, p), (None, part(60))]
    rows = [(i, " ".join(w)) for i, w in rows]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((x["doc_id"], x["n_words"], x["n_removed"]) for x in substring_dedup.remove_repeats(docs).collect()), key=str)
    want = []
    for i, t in rows:
        words = t.split()
        gone = [False] * len(words)
        for j in range(len(words) - 49):
            if i is not None and any(k is not None and k < i and (" " + " ".join(words[j : j + 50]) + " ") in f" {u} " for k, u in rows):
                gone[j : j + 50] = [True] * 50
        want.append((i, len(words), sum(gone)))
    assert got == sorted(want, key=str)
    left = substring_dedup.without_repeats(docs).collect()
    assert sorted(((x["doc_id"], len(x["text"].split())) for x in left), key=str) == sorted(((i, n - gone) for i, n, gone in want), key=str)
