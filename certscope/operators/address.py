"""Address repair against a street register by edit similarity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from certscope.config import Cleaning
from certscope.functions.text import levenshtein_similarity, most_edits, normalise
from certscope.session import cut

#: Register streets that meet all strings at once.
STREET_BLOCK = 2_000


def _streets(register: DataFrame) -> DataFrame:
    return register.select(normalise("street").alias("ref_norm"), F.col("street").alias("ref_street")).groupBy("ref_norm").agg(F.min("ref_street").alias("ref_street"))


def _strings(dirty: DataFrame) -> DataFrame:
    return dirty.select(normalise("raw").alias("raw_norm")).filter("raw_norm IS NOT NULL").distinct()


def best_match(dirty: DataFrame, register: DataFrame, norm: str = "max_len") -> DataFrame:
    """raw_norm, ref_street, similarity: for every different string the most
    similar street; ties take the smallest one.

    A register of up to ``STREET_BLOCK`` streets meets all strings. With a
    larger one, strings that are like a street take their match from
    ``blocked_match``, and only the rest meets the register, a block at a
    time; the result is the same."""
    streets, strings = _streets(register), _strings(dirty)
    found = streets.count()
    if found <= STREET_BLOCK:
        return _most_similar(strings, streets, norm)
    streets, best = cut(streets), None
    if norm == "max_len":
        best = cut(blocked_match(dirty, register))
        strings = cut(strings.join(best, "raw_norm", "left_anti"))
    blocks = -(-found // STREET_BLOCK)
    dealt = cut(streets.withColumn("_block", F.pmod(F.xxhash64("ref_norm"), F.lit(blocks))))
    for block in range(blocks):
        one = cut(_most_similar(strings, dealt.filter(F.col("_block") == block).drop("_block"), norm))
        best = one if best is None else best.unionByName(one)
    return best.groupBy("raw_norm").agg(F.min(F.struct((-F.col("similarity")).alias("s"), "ref_street")).alias("best")).select("raw_norm", F.col("best.ref_street").alias("ref_street"), (-F.col("best.s")).alias("similarity"))


def _most_similar(strings: DataFrame, streets: DataFrame, norm: str) -> DataFrame:
    """``streets`` is a block of checked size."""
    scored = strings.join(F.broadcast(streets)).select("raw_norm", "ref_street", levenshtein_similarity("raw_norm", "ref_norm", norm).alias("similarity"))
    return scored.groupBy("raw_norm").agg(F.min(F.struct((-F.col("similarity")).alias("s"), "ref_street")).alias("best")).select("raw_norm", F.col("best.ref_street").alias("ref_street"), (-F.col("best.s")).alias("similarity"))


def grams(text: Column | str, q: int) -> Column:
    """Different (gram, occurrence) tokens of a string, as one array."""
    padded = F.concat(F.lit("\u0001" * (q - 1)), text, F.lit("\u0002" * (q - 1)))
    raw = F.transform(F.sequence(F.lit(1), F.length(padded) - q + 1), lambda i: F.substring(padded, i, F.lit(q)))
    return F.transform(raw, lambda g, i: F.concat(g, F.lit("#"), F.size(F.filter(F.slice(raw, F.lit(1), i + 1), lambda h: h == g)).cast("string")))


def blocked_pairs(left: DataFrame, right: DataFrame, phi: float, q: int = 2, within: str | None = None) -> DataFrame:
    """(a, b, similarity) of all pairs of strings (column text) from two tables
    that are at least phi alike, without comparing all.

    With d edits allowed, two strings share all but q*d of the longer one's
    padded grams, so among the q*d + 1 rarest grams of each at least one is
    common. Only strings that meet in such a gram, and whose lengths differ by
    no more than d, are compared; a string so short that all its grams may go
    also meets others like it. ``within`` names a column in both tables that
    must agree, and which the result then has too."""
    keys = [within] if within else []
    sides = left.select("text", *keys, F.lit(0).alias("side")).unionByName(right.select("text", *keys, F.lit(1).alias("side"))).distinct()
    tokens = sides.withColumn("gram", F.explode(grams("text", q)))
    rarity = tokens.groupBy("gram").agg(F.count(F.lit(1)).alias("n"))
    # The longer of a matching pair has at most length / phi characters.
    ranked = (
        tokens.join(rarity, "gram")
        .groupBy("side", "text", *keys)
        .agg(F.sort_array(F.collect_list(F.struct("n", "gram"))).alias("ordered"))
        .withColumn("keep", F.floor((1 - F.lit(phi)) * (F.length("text") / F.lit(phi)) + 1e-9).cast("int") * q + 1)
    )
    all_grams, few = F.transform("ordered", lambda o: o["gram"]), F.transform(F.slice("ordered", F.lit(1), F.col("keep")), lambda o: o["gram"])
    short = F.col("keep") >= F.size("ordered")
    keyed = ranked.select("side", "text", *keys, F.explode(F.when(short, F.array_append(all_grams, F.lit("\u0003short"))).otherwise(few)).alias("gram"))
    a = keyed.filter("side = 0").select(F.col("text").alias("a"), "gram", *keys)
    b = keyed.filter("side = 1").select(F.col("text").alias("b"), "gram", *keys)
    longer = F.when(F.length("a") >= F.length("b"), F.col("a")).otherwise(F.col("b"))
    near = a.join(b, ["gram", *keys]).filter(F.abs(F.length("a") - F.length("b")) <= most_edits(longer, phi)).select("a", "b", *keys).distinct()
    return near.withColumn("similarity", levenshtein_similarity("a", "b")).filter(F.col("similarity") >= phi)


def length_band(left: DataFrame, right: DataFrame, phi: float, step: int = 4) -> DataFrame:
    """(a, b) of strings (column text) whose lengths alone allow a similarity of
    phi: an equi-join on classes of the longer side's lengths. A filter to put
    before others, for it keeps much."""
    a = left.select(F.col("text").alias("a")).distinct().withColumn("band", F.explode(F.sequence(F.floor(F.ceil(F.length("a") * phi) / step), F.floor(F.floor(F.length("a") / phi + 1e-9) / step))))
    b = right.select(F.col("text").alias("b")).distinct().withColumn("band", F.floor(F.length("b") / step))
    longer = F.greatest(F.length("a"), F.length("b"))
    return a.join(b, "band").filter(F.abs(F.length("a") - F.length("b")) <= F.floor((1 - phi) * longer + 1e-9)).select("a", "b")


def deletion_keys(text: Column | str, most_edits: int) -> Column:
    """The text and all it becomes by deleting up to ``most_edits`` characters."""
    keys = F.array(F.col(text) if isinstance(text, str) else text)
    for _ in range(most_edits):
        shorter = F.flatten(F.transform(keys, lambda t: F.transform(F.when(F.length(t) > 0, F.sequence(F.lit(1), F.length(t))).otherwise(F.array().cast("array<int>")), lambda i: F.concat(F.substring(t, F.lit(1), i - 1), F.substring(t, i + 1, F.length(t))))))
        keys = F.array_distinct(F.concat(keys, shorter))
    return keys


def deletion_pairs(left: DataFrame, right: DataFrame, most_edits: int = 1) -> DataFrame:
    """(a, b, distance) of all strings (column text) at most so many edits
    apart: two such strings have a common deletion key. Meant for one or two
    edits of short strings."""
    a = left.select(F.col("text").alias("a")).distinct().withColumn("key", F.explode(deletion_keys("a", most_edits)))
    b = right.select(F.col("text").alias("b")).distinct().withColumn("key", F.explode(deletion_keys("b", most_edits)))
    met = a.join(b, "key").select("a", "b").distinct()
    return met.withColumn("distance", F.levenshtein("a", "b").cast("long")).filter(F.col("distance") <= most_edits)


def near_texts(docs: DataFrame, identity: str, text: str, within: str, most_edits: int = 4) -> DataFrame:
    """(a, b, distance): whole texts at most ``most_edits`` edits apart.

    Equal texts (of one ``within``) are one class, named by its smallest
    identity: a row (class, member, 0) for each other member. Different texts
    are paired once, class by class. Of the most_edits + 1 equal segments of
    the shorter text one stands unchanged in the longer one, shifted by no more
    than the edits before it; so a text looks for the segments of each length
    that is possible at these few places, and meets only what it finds.
    Distances are then bounded. Null and empty texts take no part."""
    rows = docs.select(F.col(identity).alias("id"), F.col(within).alias("w"), F.col(text).alias("t")).filter(F.length("t") > 0)
    classes = cut(rows.groupBy("w", "t").agg(F.min("id").alias("rep")))
    parts, t, size = most_edits + 1, most_edits, F.length("t")
    place = lambda n, i: F.floor(n * i / parts).cast("int")
    own = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), place(size, i).alias("at"), (place(size, i + 1) - place(size, i)).alias("n")) for i in range(parts)]))
    segments = classes.select("w", F.col("rep").alias("a"), size.alias("size"), "t", own.alias("s")).select("w", "a", "size", F.col("s.i").alias("i"), F.xxhash64(F.expr("substring(t, s.at + 1, s.n)")).alias("h"))
    # A longer (or equally long) text asks for segments of texts shorter by 0..t.
    asks = F.explode(F.array(*[F.struct(F.lit(d).alias("d"), F.lit(i).alias("i"), F.lit(x).alias("x")) for d in range(t + 1) for i in range(parts) for x in range(-min(i, t), min(i, t) + 1) if abs(x) + abs(d - x) <= t]))
    probe = classes.select("w", F.col("rep").alias("b"), "t", size.alias("long"), asks.alias("q")).withColumn("size", F.col("long") - F.col("q.d")).filter("size > 0")
    at = place(F.col("size"), F.col("q.i"))
    probe = probe.withColumn("at", at + F.col("q.x")).withColumn("n", place(F.col("size"), F.col("q.i") + 1) - at).filter("at >= 0 AND at + n <= long")
    probe = probe.select("w", "b", "size", F.col("q.i").alias("i"), F.xxhash64(F.expr("substring(t, at + 1, n)")).alias("h")).distinct()
    met = cut(segments.join(probe, ["w", "size", "i", "h"]).filter("a <> b").select("a", "b").distinct())
    texts = classes.select("rep", "t")
    both = met.join(texts.select(F.col("rep").alias("a"), F.col("t").alias("ta")), "a").join(texts.select(F.col("rep").alias("b"), F.col("t").alias("tb")), "b")
    near = both.withColumn("distance", F.levenshtein("ta", "tb", most_edits)).filter("distance > 0")
    pairs = near.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), F.col("distance").cast("long").alias("distance")).distinct()
    members = rows.join(classes, ["w", "t"]).filter("id <> rep").select(F.col("rep").alias("a"), F.col("id").alias("b"), F.lit(0).cast("long").alias("distance"))
    return pairs.unionByName(members)


def blocked_match(dirty: DataFrame, register: DataFrame, phi: float = Cleaning.phi, q: int = 2) -> DataFrame:
    """``best_match`` for similarities of at least phi through
    ``blocked_pairs``; the result is that of the full comparison."""
    streets = _streets(register)
    kept = blocked_pairs(_strings(dirty).withColumnRenamed("raw_norm", "text"), streets.select(F.col("ref_norm").alias("text")), phi, q)
    named = kept.select(F.col("a").alias("raw_norm"), F.col("b").alias("ref_norm"), "similarity").join(streets, "ref_norm")
    return named.groupBy("raw_norm").agg(F.min(F.struct((-F.col("similarity")).alias("s"), "ref_street")).alias("best")).select("raw_norm", F.col("best.ref_street").alias("ref_street"), (-F.col("best.s")).alias("similarity"))


def repair_address(dirty: DataFrame, matches: DataFrame, phi: float = Cleaning.phi) -> DataFrame:
    """The dirty rows with clean_street, similarity and status.

    A string takes the street most like it when their similarity reaches phi
    (inclusive): ``exact`` when they are equal, else ``repaired``; the rest is
    ``unresolved`` and keeps its text."""
    best = matches.select("raw_norm", "ref_street", "similarity")
    joined = dirty.withColumn("raw_norm", normalise("raw")).join(best, "raw_norm", "left")
    good = F.coalesce(F.col("similarity") >= phi, F.lit(False))
    return joined.withColumns({
        "clean_street": F.when(good, F.col("ref_street")).otherwise(F.col("raw")),
        "status": F.when(good & (F.col("similarity") == 1), F.lit("exact")).when(good, F.lit("repaired")).otherwise(F.lit("unresolved")),
    }).drop("ref_street")


def reconstruct(repaired: DataFrame, register: DataFrame) -> DataFrame:
    """House number, ZIP and coordinates completed from the matched street.

    A row without house number takes the street's smallest one and all that
    goes with it. Each field says whether it was kept, filled or corrected, or
    is still missing."""
    exact = register.select(F.col("street").alias("s1"), F.col("house_no").alias("h1"), F.struct("house_no", "zip", "lat", "lon").alias("by_house"))
    street = register.groupBy(F.col("street").alias("s2")).agg(F.min(F.struct("house_no", "zip", "lat", "lon")).alias("by_street"))
    matched = F.col("status") != "unresolved"
    rows = repaired.join(exact, (F.col("clean_street") == F.col("s1")) & (F.col("house_no") == F.col("h1")) & matched, "left").join(street, (F.col("clean_street") == F.col("s2")) & matched, "left")
    ref = F.coalesce("by_house", "by_street")

    def status(old: Column, new: Column) -> Column:
        return (
            F.when(old.isNull() & new.isNull(), F.lit("missing"))
            .when(old.isNull(), F.lit("filled"))
            .when(new.isNull() | (old == new), F.lit("kept"))
            .otherwise(F.lit("corrected"))
        )

    return rows.withColumn("ref", ref).select(
        "cert_id",
        "raw",
        "clean_street",
        "similarity",
        "status",
        F.coalesce("house_no", "ref.house_no").alias("house_no"),
        F.coalesce("ref.zip", "zip").alias("zip"),
        F.coalesce("ref.lat", "lat").alias("lat"),
        F.coalesce("ref.lon", "lon").alias("lon"),
        status(F.col("zip"), F.col("ref.zip")).alias("zip_status"),
        status(F.struct("lat", "lon").getField("lat"), F.col("ref.lat")).alias("coord_status"),
    )


def report(repaired: DataFrame) -> DataFrame:
    """One row: how many addresses went which way, and the mean similarity of
    those replaced."""
    def number(status: str) -> Column:
        return F.count_if(F.col("status") == status).alias(f"n_{status}")

    return repaired.agg(F.count(F.lit(1)).alias("n"), number("exact"), number("repaired"), number("geocoded"), number("unresolved"), F.avg(F.when(F.col("status").isin("exact", "repaired"), F.col("similarity"))).alias("mean_similarity"))
