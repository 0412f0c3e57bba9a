"""Exact deduplication by a tree merge of sorted digest runs (DataFrame
functions only).

Every input partition becomes one run: its different digests, each with the
best identifier and the number of rows. Runs whose numbers share all but their
low bits merge in binomial rounds. A round exchanges the rows of these runs by
ranges of (merged run, digest), sorts each range, and passes once over the
sorted rows; neighbours that are equal melt into one, which keeps the better
identifier and the summed count. After the last round one run is left, spread
over the cluster by digest range. No round ever moves more rows than there are
(run, digest) pairs, so a digest held by a third of all rows costs one row a
run.

Equality is verified at every level: rows melt only where a second digest and
the byte length agree as well.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import ascii_lower, cut, numbered, without_rows

#: What makes two texts one: digest, second digest, length.
SAME = ["digest", "second", "n_bytes"]
#: Digests that a range of a round is meant to hold.
RANGE_ROWS = 500_000


def digests(docs: DataFrame, *keep) -> DataFrame:
    """(kept columns, digest, second, n_bytes, run) of the normalised text;
    null is empty."""
    text = F.coalesce(docs["text"], F.lit(""))
    normal = ascii_lower(text)
    return docs.select(
        *keep,
        F.unhex(F.sha2(normal, 256)).alias("digest"),
        F.xxhash64(normal).alias("second"),
        F.octet_length(text).cast("long").alias("n_bytes"),
        F.spark_partition_id().alias("run"),
    )


def merge_runs(rows: DataFrame, runs: int, keep: str = "max", fan_in_bits: int = 3) -> DataFrame:
    """Merge the runs of ``rows`` (id, digest, second, n_bytes, run) round by
    round to one row per text: (digest, second, n_bytes, keep_id, group_size).

    ``keep`` says whether the largest or the smallest identifier is retained;
    the identifier may be of any type that has an order. It travels in a
    struct, for which Spark has no hash aggregate: every level melts sorted
    rows in one pass."""
    best = F.max if keep == "max" else F.min
    level = cut(rows.groupBy("run", *SAME).agg(best(F.struct("id")).alias("keep_id"), F.count(F.lit(1)).alias("group_size")))
    for _ in range(max(1, math.ceil(math.log2(max(2, runs)) / fan_in_bits))):
        ranges = max(1, -(-level.count() // RANGE_ROWS))
        exchanged = level.withColumn("run", F.shiftright("run", fan_in_bits)).repartitionByRange(ranges, "run", "digest").sortWithinPartitions("run", *SAME)
        level = cut(exchanged.groupBy("run", *SAME).agg(best("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size")))
    return level.drop("run").withColumn("keep_id", F.col("keep_id.id"))


def _groups(rows: DataFrame, keep: str, fan_in_bits: int) -> DataFrame:
    """Merged groups of two rows and more."""
    runs = (rows.agg(F.max("run").alias("last")).first()["last"] or 0) + 1
    return cut(merge_runs(rows, runs, keep, fan_in_bits).filter("group_size > 1"))


def exact_groups(docs: DataFrame, keep: str = "max", fan_in_bits: int = 3) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256.

    Equal texts are those identical after lower-casing A-Z. Defined cases: a
    null text equals an empty one; a null doc_id never wins against another
    and is kept only when its whole group has none; rows that repeat the kept
    doc_id are all marked kept; a text of any length is digested whole, by the
    functions of the plan; columns of other names are ignored; an empty table
    gives no rows."""
    rows = cut(digests(docs, docs["doc_id"].cast("long").alias("id")))
    joined = rows.join(_groups(rows, keep, fan_in_bits), SAME, "left")
    keep_id = F.when(F.col("group_size").isNull(), F.col("id")).otherwise(F.col("keep_id"))
    return joined.select(
        F.col("id").alias("doc_id"),
        keep_id.alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        F.col("id").eqNullSafe(keep_id).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def drop_exact_copies(docs: DataFrame, keep: str = "max") -> DataFrame:
    """The rows of ``docs``, all columns, that stay: of equal texts one row,
    that with the best doc_id.

    Rows are told apart by an identifier of their own, so a text that is there
    once always stays, whatever other rows share its doc_id. Of rows that
    repeat the best doc_id one stays; a null doc_id stays only where its whole
    group has none. Null and empty texts are copies of each other; an empty
    table gives no rows."""
    rows, name, shared = numbered(docs)
    # The row number breaks ties, and a null doc_id loses on either side.
    worst = F.coalesce(rows["doc_id"].cast("long"), F.lit(-(1 << 63) if keep == "max" else (1 << 63) - 1))
    ident = F.struct(worst.alias("doc_id"), (rows["doc_id"].isNotNull() if keep == "max" else rows["doc_id"].isNull()).alias("named"), rows[name].alias("row")) if shared else rows[name]
    found = cut(digests(rows, ident.alias("id")))
    gone = found.join(_groups(found, keep, 3), SAME).filter("id <> keep_id")
    return without_rows(rows, name, gone.select((F.col("id.row") if shared else F.col("id")).alias("row")))
