"""Document fingerprints by one-permutation minwise hashing, with DataFrame expressions only.

Every shingle of five words (all words, where there are fewer) is hashed once. The hash's
high bits name a bin, and a bin keeps its least hash. An empty bin borrows from a bin
that isn't empty, which its own random order of all bins puts first, so a borrowed value matches with
the same probability as any other. Of each bin the low eight bits are stored, and
a likeness takes off what eight bits agree by chance.

A null text is an empty one. Texts without a word have no bins: their fingerprint is an empty
string, and they are like each other (1) and like nothing else (0). Rows without a doc_id come last
in descending order; equal ids are ordered by text. Repeated rows are kept. Tables of no rows give
no rows; a single row is its own next document. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dualmix.llm.common import parts

BIN_BITS = 7
BINS = 1 << BIN_BITS
LOW_BITS = 8
SHINGLE = 5


def let(x: Column, f: Callable[[Column], Column]) -> Column:
    """``f(x)`` with ``x`` evaluated once, however often ``f`` uses it."""
    return F.get(F.transform(F.array(x), lambda v: f(v)), F.lit(0))


def shingle_hashes(text: Column, size: int = SHINGLE) -> Column:
    words = F.array_remove(F.split(F.coalesce(text, F.lit("")), r"[\x20\x09-\x0D]+"), "")

    def shingles(h: Column) -> Column:
        n = F.size(h)
        runs = F.transform(F.slice(h, 1, F.greatest(n - (size - 1), F.lit(0))), lambda x, i: F.xxhash64(x, *(F.get(h, i + k) for k in range(1, size))))
        return F.when(n >= size, runs).when(n > 0, F.array(F.xxhash64(h))).otherwise(F.array().cast("array<bigint>"))

    return let(F.transform(words, lambda w: F.xxhash64(w)), shingles)


def _bin(h: Column) -> Column:
    return F.shiftrightunsigned(h, 64 - BIN_BITS).cast("int")


def fingerprint(text: Column) -> Column:
    """The low bits of all bins as an array of bytes; an empty array for texts without a word."""

    def least(s: Column) -> Column:  # sorted hashes lie bin by bin
        return F.filter(s, lambda x, i: (i == 0) | (_bin(x) != _bin(F.get(s, i - 1))))

    def dense(m: Column) -> Column:
        def borrowed(b: Column) -> Column:
            return F.array_min(F.transform(m, lambda x: F.struct(F.xxhash64(b, _bin(x)).alias("order"), x.alias("value"))))["value"]

        def every(full: Column) -> Column:
            def one(b: Column) -> Column:
                return let(F.array_position(full, b).cast("int"), lambda at: F.when(at > 0, F.get(m, at - 1)).otherwise(borrowed(b)))

            return F.transform(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda b: (one(b).bitwiseAND((1 << LOW_BITS) - 1) - (1 << LOW_BITS - 1)).cast("tinyint"))

        return F.when(F.size(m) > 0, let(F.transform(m, lambda x: _bin(x)), every)).otherwise(F.array().cast("array<tinyint>"))

    return let(let(F.sort_array(shingle_hashes(text)), least), dense)


def packed(bins: Column) -> Column:
    """The bins as lowercase hexadecimal digits, two a bin."""
    return F.lower(F.array_join(F.transform(bins, lambda v: F.lpad(F.hex(v.cast("int") + (1 << LOW_BITS - 1)), 2, "0")), ""))


def likeness(a: Column, b: Column) -> Column:
    """Estimated Jaccard likeness of the shingle sets behind two fingerprints."""
    same = F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda x: x)) / F.lit(float(BINS))
    chance = 1 / (1 << LOW_BITS)
    corrected = F.greatest(F.lit(0.0), (same - chance) / (1 - chance))
    return F.when((F.size(a) == 0) | (F.size(b) == 0), (F.size(a) == F.size(b)).cast("double")).otherwise(corrected)


def with_next(docs: DataFrame, columns: list[str], buckets: int) -> DataFrame:
    """``docs`` with ``next_<c>`` of the document that follows in descending order of doc_id; the first follows the last.

    Ids are cut into ranges at quantiles. The first document of each range is also dealt, as a guest, to the
    range before it, so one shuffle shows every row its successor.
    """
    id_ = F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)))
    keys = docs.select(id_.alias("_key"))
    cuts = keys.agg(F.percentile_approx("_key", [i / buckets for i in range(1, buckets)], 10_000).alias("q")).first()["q"] if buckets > 1 else []
    cuts = sorted(set(cuts or []))
    bucket = F.size(F.filter(F.lit(cuts).cast("array<bigint>"), lambda c: c <= F.col("_key"))) if cuts else F.lit(0)
    heads = {r["b"]: r["k"] for r in keys.groupBy(bucket.alias("b")).agg(F.max("_key").alias("k")).collect()}  # a row a range
    order = sorted(heads, reverse=True)
    host = [(heads[b], order[i - 1]) for i, b in enumerate(order)]  # the first range's host is the last
    guest = F.lit(None).cast("int")
    if host:
        at = F.array_position(F.lit([k for k, _ in host]).cast("array<bigint>"), F.col("_key")).cast("int")
        guest = let(at, lambda i: F.when(i > 0, F.get(F.lit([b for _, b in host]).cast("array<int>"), i - 1)))
    places = F.filter(F.array(F.struct(bucket.cast("int").alias("bucket"), F.lit(0).alias("guest")), F.struct(guest.alias("bucket"), F.lit(1).alias("guest"))), lambda p: p["bucket"].isNotNull())
    dealt = docs.withColumn("_key", id_).withColumn("_place", F.explode(places))
    w = Window.partitionBy("_place.bucket").orderBy("_place.guest", F.desc("_key"), "text")
    out = dealt.select("*", *(F.lead(c).over(w).alias(f"next_{c}") for c in columns))
    return out.where(F.col("_place.guest") == 0).drop("_key", "_place")


def compare_edited(docs: DataFrame) -> DataFrame:
    """Fingerprints of every document and of its edited text, whose last third comes from the next document."""
    marked = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("fp", fingerprint(F.col("text")))
    both = with_next(marked, ["text", "fp"], 2 * parts(docs)).withColumn("n", F.length("text"))
    third = F.floor(F.col("n") / 3).cast("int")
    edited = both.withColumn("edited", F.concat(F.substring("text", F.lit(1), F.col("n") - third), F.substring("next_text", F.lit(1), third))).withColumn("edited_fp", fingerprint(F.col("edited")))
    return edited.select(
        "doc_id",
        F.col("n").cast("long").alias("n_chars"),
        F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        packed(F.col("fp")).alias("fingerprint"),
        packed(F.col("edited_fp")).alias("edited_fingerprint"),
        likeness(F.col("fp"), F.col("edited_fp")).alias("near_edited"),
        likeness(F.col("fp"), F.col("next_fp")).alias("near_next"),
    )
