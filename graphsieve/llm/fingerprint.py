"""Document fingerprints by a homomorphic multiset hash, with DataFrame functions only.

A text is a multiset of paragraphs (its lines; empty ones do not count). Every paragraph is hashed to a wide
vector and the vectors are added lane by lane modulo powers of two. So the order of paragraphs does not matter,
and a paragraph is inserted or deleted by adding or subtracting its vector: `combine` and `remove` do that on
fingerprints alone.

A paragraph's vector has WIDTH lanes, all modulo 2^32. The first LANES hold hashes of the whole paragraph and decide
equality. The next BITS, and a last one that counts, describe its word pairs (its last word stands alone): for each of 64 bits, how many of the
paragraph's pairs have that bit set in their hash. Twice such a lane less the count is a random-sign sum, so the mean square of
the difference of two fingerprints' lanes estimates the size of their multisets' difference, and

    likeness = 1 - |x - y|^2 / (|x|^2 + |y|^2)

is 1 for equal multisets and about 0 for texts with nothing in common. It is kept within 0 and 1. A fingerprint is the
whole vector in hexadecimal digits, eight for each lane, so two of them are all that `likeness` needs. Whole
paragraphs are too coarse for it: most texts are one line, which any edit changes.

Edge cases. A null text is empty; an empty text has the zero vector; two empty texts have likeness 1. Rows that
share an id are ordered by a hash of their text, and dealt out by it. Repeated rows are each other's next document but for the
last of them. A single row is its own next document. Rows with a null id come first. Empty tables give no rows; other
columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import ordered_buckets, with_guests

LANES = 16
BITS = 64
WIDTH = LANES + BITS + 1
HALF = (1 << 32) - 1
FIELD = (1 << 32) | 1
FIRST = -(1 << 63)


def pair_sums(h: Column) -> list[Column]:
    """Sums over rows of one pair hash each: bits k and k + 32 are counted in the two halves of sum k."""
    return [F.sum(F.shiftrightunsigned(h, k).bitwiseAND(F.lit(FIELD))).alias(f"b{k}") for k in range(32)]


def vectors(texts: DataFrame, keys: list[str], text: str) -> DataFrame:
    """keys, lanes array<long>: the vector of each row of texts, reduced modulo 2^32.

    Rows with the same keys are one multiset.
    """
    lines = F.filter(F.split(F.coalesce(F.col(text), F.lit("")), "\n", -1), lambda x: x != "")
    unit = texts.select(*keys, F.explode_outer(lines).alias("_line"))
    unit = unit.select(*keys, "_line", F.split("_line", " ", -1).alias("_words"))
    linked = F.arrays_zip(F.col("_words").alias("w"), F.slice("_words", 2, F.size("_words")).alias("v"))
    unit = unit.select(*keys, "_line", F.posexplode_outer(linked).alias("_k", "_at"))
    unit = unit.select(*keys, F.when(F.col("_k") == 0, F.col("_line")).alias("_line"), F.when(F.col("_at").isNotNull(), F.xxhash64("_at.w", "_at.v")).alias("_pair"))
    hashes = []
    for k in range(LANES // 2):
        h = F.when(F.col("_line").isNotNull(), F.xxhash64("_line", F.lit(k)))
        hashes += [F.sum(h.bitwiseAND(F.lit(HALF))).alias(f"p{2 * k}"), F.sum(F.shiftrightunsigned(h, 32)).alias(f"p{2 * k + 1}")]
    sums = unit.groupBy(*keys).agg(*hashes, *pair_sums(F.col("_pair")), F.count("_pair").alias("pairs"))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    whole = [F.pmod(zero(f"p{k}"), F.lit(1 << 32)) for k in range(LANES)]
    low = [zero(f"b{k}").bitwiseAND(F.lit(HALF)) for k in range(32)]
    high = [F.shiftrightunsigned(zero(f"b{k}"), 32) for k in range(32)]
    return sums.select(*keys, F.array(*whole, *low, *high, F.pmod(zero("pairs"), F.lit(1 << 32))).alias("lanes"))


def combine(a: Column, b: Column, modulus: int = 1 << 32) -> Column:
    """The lanes of the union of two multisets."""
    return F.zip_with(a, b, lambda x, y: F.pmod(x + y, F.lit(modulus)))


def remove(a: Column, b: Column, modulus: int = 1 << 32) -> Column:
    """The lanes of multiset a after its part b is taken out."""
    return F.zip_with(a, b, lambda x, y: F.pmod(x - y, F.lit(modulus)))


def hex_of(lanes: Column) -> Column:
    return F.concat_ws("", F.transform(lanes, lambda x: F.lpad(F.lower(F.hex(x)), 8, "0")))


def lanes_of(fingerprint: Column) -> Column:
    """The vector that a fingerprint spells out."""
    return F.transform(F.sequence(F.lit(0), F.lit(WIDTH - 1)), lambda k: F.conv(F.substring(fingerprint, 8 * k + 1, F.lit(8)), 16, 10).cast("long"))


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of value, which is computed once however often body uses it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def likeness(a: Column, b: Column) -> Column:
    """How alike the multisets of two vectors are (of two fingerprints: of their lanes_of); see the module's text."""
    signs = lambda lanes: F.transform(F.slice(lanes, LANES + 1, BITS), lambda x: (2 * x - F.get(lanes, F.lit(WIDTH - 1))).cast("double"))
    total = lambda xs: F.aggregate(xs, F.lit(0.0), lambda s, x: s + x * x)
    sizes = lambda v: F.struct(total(F.zip_with(v["x"], v["y"], lambda x, y: x - y)).alias("apart"), (total(v["x"]) + total(v["y"])).alias("both"))
    share = lambda s: F.when(s["both"] == 0, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), 1 - s["apart"] / s["both"])))
    return let(let(F.struct(signs(a).alias("x"), signs(b).alias("y")), sizes), share)


def fingerprints(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fingerprint, lanes) of the multiset of paragraphs under each id."""
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    return vectors(rows, ["doc_id"], "text").withColumn("fingerprint", hex_of(F.col("lanes")))


def edited_text(text: Column, after: Column) -> Column:
    """The last half of a text (rounded down) replaced by the first as many characters of the next."""
    half = F.floor(F.length(text) / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), F.length(text) - half), F.substring(after, F.lit(1), half))


def fingerprint_query(docs: DataFrame, *, octets_each: int = 4 << 20) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next for every document.

    Documents are dealt into buckets of consecutive ids, about octets_each octets of text each; the first row of a bucket also
    goes to the bucket before it (the first of all also to the last), so that every document meets its next one
    without a global sort. All that follows stays inside the buckets: one exchange in all.
    """
    text = F.coalesce("text", F.lit(""))
    key = F.struct(F.coalesce(F.col("doc_id").cast("long"), F.lit(FIRST)).alias("id"), F.xxhash64(text).alias("hash"))
    rows = docs.select("doc_id", key.alias("key"), text.alias("text"))
    dealt = with_guests(rows, "key", ordered_buckets(rows, "key", octets_each, F.octet_length("text")), around=True)
    line = W.partitionBy("bucket").orderBy("guest", "key", "text")
    placed = dealt.withColumn("turn", F.row_number().over(line)).withColumn("after", F.lead("text").over(line))
    edited = edited_text(F.col("text"), F.coalesce("after", F.lit("")))
    both = placed.select("bucket", "turn", "guest", "doc_id", "text", F.when(F.col("guest") == 0, edited).alias("edited"))
    facts = F.struct("guest", "doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2(F.col("edited").cast("binary"), 256).alias("sha"))
    kinds = F.array(F.struct(F.lit(0).alias("kind"), F.col("text").alias("text")), F.struct(F.lit(1).alias("kind"), F.col("edited").alias("text")))
    units = both.select("bucket", "turn", facts.alias("facts"), F.explode(F.when(F.col("guest") == 0, kinds).otherwise(F.slice(kinds, 1, 1))).alias("unit"))
    units = units.select("bucket", "turn", "facts", "unit.kind", "unit.text")
    made = vectors(units, ["bucket", "turn", "facts", "kind"], "text")
    side = lambda k, name: F.max(F.when(F.col("kind") == k, F.col("lanes"))).alias(name)
    each = made.groupBy("bucket", "turn", "facts").agg(side(0, "own"), side(1, "edited"))
    line = W.partitionBy("bucket").orderBy("turn")
    each = each.withColumn("next", F.lead("own").over(line)).where("facts.guest = 0")
    return each.select(
        "facts.doc_id",
        "facts.n_chars",
        F.col("facts.sha").alias("edited_sha256"),
        hex_of(F.col("own")).alias("fingerprint"),
        hex_of(F.col("edited")).alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("edited")).alias("near_edited"),
        likeness(F.col("own"), F.col("next")).alias("near_next"),
    )
