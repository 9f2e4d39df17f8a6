"""Document fingerprints from spot signatures [native].

A spot is a common word, the anchor; its signature is the anchor and a chain of the
content words that follow, common words skipped. Signatures sit in running prose and
hardly ever in lists, menus or boilerplate. A fingerprint is the sorted set of a text's
signatures, eight hex digits each, and two texts are alike as the Jaccard index of their
sets. ``near_duplicates`` compares texts whose sets have neighbouring lengths only, and
of these only pairs that share one of their rarest signatures.

A chain ends early when ``reach`` anchors stand in its way. A text without any anchor has
one signature, the text itself; an empty text has none, its fingerprint is empty, and it is
like another empty text (1) and unlike all others (0).

Nulls: a null text is empty; null ids stand below all others. Rows of one doc_id follow
each other by text. One document is its own next one. Equal texts have equal
fingerprints. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import array_literal, documents, settle, shuffle_partitions

CHAIN, REACH = 2, 4
# Common words of English, German, French and Spanish.
ANCHORS = (
    "the of and a to in is was it for with he be on by that are at you had not or have from this but which they were there an as "
    "der die das und den von zu mit sich des ist im nicht auf ein eine dem für als auch es an werden aus er hat dass sie nach wird bei "
    "le la les et un une du que est dans qui pour au pas sur par plus ne se ce il sont ou avec son aux "
    "el los las y del por con su una no lo al como más pero sus para"
).split()


def spot_set(text: Column, chain: int = CHAIN, reach: int = REACH, anchors: list[str] | tuple[str, ...] = tuple(ANCHORS)) -> Column:
    """Sorted distinct 32-bit hashes of a text's signatures."""
    words = F.concat(F.lit(" "), F.trim(F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}]+", " ")), F.lit(" "))
    marked = F.regexp_replace(words, f"(?<= )({'|'.join(sorted(set(anchors)))})(?= )", "\u0001$1")
    # an anchor and what follows it, looked at without being consumed; each lambda below sees its own element only
    spans = F.regexp_extract_all(marked, F.lit(f"(?=\u0001([^ ]+(?: [^ ]+){{0,{chain + reach}}}))\u0001"), F.lit(1))

    def signature(span: Column) -> Column:
        return F.hash(F.substring_index(F.regexp_replace(span, " \u0001[^ ]+", ""), " ", chain + 1))

    def found(spans: Column) -> Column:
        whole = F.when(F.length(text) > 0, F.array(F.hash(text))).otherwise(F.array().cast("array<int>"))
        return F.when(F.size(spans) > 0, F.array_sort(F.array_distinct(F.transform(spans, signature)))).otherwise(whole)

    return F.transform(F.array(spans), found)[0]


def fingerprint(spots: Column) -> Column:
    return F.array_join(F.transform(spots, lambda x: F.lpad(F.lower(F.hex(x.cast("long").bitwiseAND(F.lit(0xFFFFFFFF)))), 8, "0")), "")


def likeness(a: Column, b: Column) -> Column:
    shared = F.size(F.array_intersect(a, b))
    return F.when((F.size(a) == 0) & (F.size(b) == 0), F.lit(1.0)).otherwise(shared / (F.size(a) + F.size(b) - shared))


def with_next(rows: DataFrame, key: str, order: list[Column], columns: list[str]) -> DataFrame:
    """Add next_<c> of the row that follows by falling key, the largest one's after the last.

    Keys are cut into ranges at keys that occur. The rows at a range's upper end also go
    to the range above as its last ones, so every range has what its last row needs.
    """
    spark = rows.sparkSession
    ranges = 8 * shuffle_partitions(spark)
    ends = rows.agg(F.percentile_approx(key, [k / ranges for k in range(1, ranges)], F.lit(max(10_000, 20 * ranges))).alias("e"), F.max(key).alias("m")).first()
    cuts = sorted({*(ends["e"] or []), ends["m"]}) if ends["m"] is not None else []
    table, n = array_literal(cuts, "bigint"), len(cuts)
    steps = [1 << k for k in range(max(1, n).bit_length(), -1, -1)]
    at = F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda p, s: F.when((p + s <= n) & (F.element_at(table, F.least(p + s, F.lit(max(1, n)))) < F.col(key)), p + s).otherwise(p))
    ranged = rows.withColumn("_range", at) if n else rows.withColumn("_range", F.lit(0))
    if n:
        upper = F.element_at(table, F.least(F.col("_range") + 1, F.lit(n))) == F.col(key)
        both = F.array(F.struct(F.col("_range").alias("r"), F.lit(False).alias("g")), F.struct(((F.col("_range") + 1) % n).alias("r"), F.lit(True).alias("g")))
        ranged = ranged.withColumn("_to", F.explode(F.when(upper, both).otherwise(F.slice(both, 1, 1)))).withColumn("_range", F.col("_to.r")).withColumn("_ghost", F.col("_to.g")).drop("_to")
    else:
        ranged = ranged.withColumn("_ghost", F.lit(False))
    window = Window.partitionBy("_range").orderBy("_ghost", F.desc(key), *order)
    for c in columns:
        ranged = ranged.withColumn(f"next_{c}", F.lead(c).over(window))
    return ranged.filter("not _ghost").drop("_range", "_ghost")


def edited_documents(docs: DataFrame) -> DataFrame:
    """doc_id, text, next_text, and edited: the second half gives way to the beginning of the next document."""
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), F.coalesce("doc_id", F.lit(-(1 << 63))).alias("_key"))
    both = with_next(rows, "_key", [F.col("text")], ["text"]).withColumn("n_chars", F.length("text").cast("long"))
    half = F.floor(F.col("n_chars") / 2).cast("int")
    return both.withColumn("edited", F.concat(F.substring("text", F.lit(1), F.col("n_chars").cast("int") - half), F.substring("next_text", F.lit(1), half))).drop("_key")


def near_duplicates(docs: DataFrame, percent: int = 80) -> DataFrame:
    """Pairs (a, b) of fingerprints at ``percent`` or more, with their likeness, and the documents of each by ``members``.

    Sets are partitioned by length so that alike ones lie in one partition or in
    neighbours; within these, a pair meets at a signature among the rarest of both.
    """
    sets = settle(docs.select(spot_set(F.coalesce("text", F.lit(""))).alias("spots")).filter("size(spots) > 0").distinct().withColumn("node", F.sha2(F.concat_ws(",", F.col("spots").cast("array<string>")), 256)), "spot-sets")
    rows = sets.select("node", F.size("spots").alias("n"), F.explode("spots").alias("spot"))
    often = rows.groupBy("spot").agg(F.count(F.lit(1)).alias("often"))
    place = F.row_number().over(Window.partitionBy("node").orderBy("often", "spot"))
    part = F.floor(F.log("n") / math.log(100 / percent))
    first = rows.join(often, "spot").withColumn("at", place).filter(F.col("at") <= F.col("n") - F.ceil(percent * F.col("n") / 100) + 1).filter("often > 1").withColumn("part", part)
    first = settle(first, "spot-prefixes")
    other = first.withColumn("part", F.explode(F.array(F.col("part"), F.col("part") + 1)))
    a, b = (x.select("part", "spot", *[F.col(c).alias(f"{c}_{k}") for c in ("node", "n", "at")]) for x, k in ((first, "a"), (other, "b")))
    # b may be the shorter one of a lower partition, or of a's own
    ordered = (F.col("n_b") < F.col("n_a")) | ((F.col("n_b") == F.col("n_a")) & (F.col("node_b") < F.col("node_a")))
    enough = (1 + F.least(F.col("n_a") - F.col("at_a"), F.col("n_b") - F.col("at_b"))) * (100 + percent) >= percent * (F.col("n_a") + F.col("n_b"))
    pairs = a.join(b, ["part", "spot"]).filter(ordered & enough).select("node_a", "node_b").distinct()
    left, right = (sets.select(F.col("node").alias(f"node_{k}"), F.col("spots").alias(f"spots_{k}")) for k in "ab")
    met = pairs.join(left, "node_a").join(right, "node_b").withColumn("likeness", likeness(F.col("spots_a"), F.col("spots_b")))
    return met.filter(F.col("likeness") * 100 >= percent - 1e-9).select(F.col("node_a").alias("a"), F.col("node_b").alias("b"), "likeness")


def members(docs: DataFrame) -> DataFrame:
    """(doc_id, node) for ``near_duplicates``."""
    spots = spot_set(F.coalesce("text", F.lit("")))
    return docs.select("doc_id", spots.alias("spots")).filter("size(spots) > 0").select("doc_id", F.sha2(F.concat_ws(",", F.col("spots").cast("array<string>")), 256).alias("node"))


def op1_spot_signatures(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = edited_documents(documents(spark, sf_dir))
    own = rows.select("doc_id", "n_chars", F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"), spot_set(F.col("text")).alias("_own"), spot_set(F.col("edited")).alias("_edited"), spot_set(F.col("next_text")).alias("_next"))
    return own.select("doc_id", "n_chars", "edited_sha256", fingerprint(F.col("_own")).alias("fingerprint"), fingerprint(F.col("_edited")).alias("edited_fingerprint"), likeness(F.col("_own"), F.col("_edited")).alias("near_edited"), likeness(F.col("_own"), F.col("_next")).alias("near_next"))
