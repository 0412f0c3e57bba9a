"""Small tables with the awkward cases every operator must take."""

from __future__ import annotations

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
SF = "/root/testdata/sf0.001"


def awkward_rows() -> list[tuple]:
    """Null and empty texts, null ids, white space only, ties, repeated rows,
    one long text, letters of other scripts, no letters at all."""
    prose = "the quick brown fox jumps over the lazy dog and runs away from the hunter in the wood"
    long = " ".join(random.Random(5).choice(prose.split()) + str(i % 977) for i in range(6000))
    texts = [prose, prose.upper(), prose, None, "", "   \n\t ", "12 34 !!", "Ärger über Öl: schön", "日本語 テキスト", "a", long, long + " end", "x" * 30_000, " nbsp word", "İstanbul ΣΑΣ"]
    rows = [(i, t, "en" if i % 2 else None, f"s{i % 3}", None if t is None else len(t)) for i, t in enumerate(texts)]
    rows.append(rows[0])  # a repeated row
    rows.append((None, "a text without an id", "en", None, 20))
    return rows


def awkward(spark):
    """With extra columns whose names clash with those used inside."""
    from pyspark.sql import functions as F

    names = ("digest", "run", "fp", "key", "block", "spans", "fold", "root", "kept", "_gone", "_id", "n", "a", "b")
    return spark.createDataFrame(awkward_rows(), SCHEMA).withColumns({c: F.lit("clash") for c in names})


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
