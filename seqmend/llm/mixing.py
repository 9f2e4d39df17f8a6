"""Mixing sources to target weights by weighted fair queueing [native].

Every source is a queue of its shuffled documents, offered up to ``epochs`` times. A
copy's virtual finish time is the words its source has given, this copy included,
divided by the source's weight. Serving copies in the order of that time and stopping
at the total budget gives each source words in proportion to its weight, and a source
that runs dry leaves its share to the others. The virtual time at which the budget is
met follows from the sources' totals alone, so no global running sum is needed: the
cut is a filter, and only who wants the served order pays for a range sort.

Nulls: a null text has size 0; the null source is a source of its own, after all
others. Rows that are equal in all columns are separate documents. An empty table
gives an empty result. Other columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, settle, shuffle_partitions

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (3, 1, 2)


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = 1.5, epochs: int = 2) -> DataFrame:
    """For (source, size) rows: each source's source_no, source_size, weight, level and target.

    ``level`` is the virtual time at which the whole mix stops; a source's target is
    its weight times the level, or all its copies if they end before.
    """
    total = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    number = F.row_number().over(Window.orderBy(F.asc_nulls_last("source"))) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("source_no") % len(weights) + 1).cast("int"))
    own = total.withColumn("source_no", number).withColumn("weight", weight).withColumn("_dry", epochs * F.col("source_size") / F.col("weight"))
    by_dry = Window.orderBy("_dry", "source_no")
    before, rest = by_dry.rowsBetween(Window.unboundedPreceding, -1), by_dry.rowsBetween(0, Window.unboundedFollowing)
    every = Window.partitionBy(F.lit(0))
    level = (budget * F.sum("source_size").over(every) - F.coalesce(F.sum(epochs * F.col("source_size")).over(before), F.lit(0))) / F.sum("weight").over(rest)
    levels = own.withColumn("_level", level)
    first = F.min(F.when(F.col("_level") <= F.col("_dry"), F.struct("_dry", "source_no", "_level"))).over(every)
    out = levels.withColumn("level", F.coalesce(first["_level"], F.max("_dry").over(every)))
    return out.select("source", "source_no", "source_size", "weight", "level", F.least(epochs * F.col("source_size").cast("double"), F.col("level") * F.col("weight")).alias("target"))


def fair_queue(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = 1.5, epochs: int = 2, seed: int = 0) -> DataFrame:
    """One row per document: doc_id, source, size, source_no, source_size, weight, level, target, before, text_hash.

    ``before`` is the words that its source gives ahead of it in one epoch. A source's
    documents are dealt over buckets of their shuffle key, so a source with a third of
    all rows is summed by many tasks.
    """
    spark = docs.sparkSession
    narrow = docs.select("doc_id", "source", F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"), F.xxhash64("text").alias("text_hash"))
    narrow = settle(narrow.withColumn("_key", F.xxhash64(F.lit(seed), "doc_id")), "mix-sizes")
    targets = settle(source_targets(narrow, weights, budget, epochs), "mix-targets")
    known, null_no = targets.filter("source is not null"), targets.filter("source is null").drop("source")
    rows = narrow.filter("source is not null").join(known, "source").unionByName(narrow.filter("source is null").crossJoin(null_no).select("source", *[c for c in narrow.columns if c != "source"], *null_no.columns))
    buckets = 4 * shuffle_partitions(spark)
    # buckets are ranges of the key, so the queue's order is the key's, however many there are
    rows = rows.withColumn("_bucket", F.shiftright((F.shiftright("_key", 40) + F.lit(1 << 23)) * F.lit(buckets), 24))
    sums = rows.groupBy("source_no", "_bucket").agg(F.sum("size").alias("_sum"))
    earlier = Window.partitionBy("source_no").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("source_no", "_bucket", F.coalesce(F.sum("_sum").over(earlier), F.lit(0)).alias("_start"))
    within = Window.partitionBy("source_no", "_bucket").orderBy("_key", "doc_id", "size", "text_hash").rowsBetween(Window.unboundedPreceding, -1)
    ranked = rows.withColumn("_inner", F.coalesce(F.sum("size").over(within), F.lit(0)))
    return ranked.join(starts, ["source_no", "_bucket"]).withColumn("before", F.col("_start") + F.col("_inner")).drop("_key", "_bucket", "_start", "_inner")


def taken_words(epochs: int = 2):
    """Words that the mix takes of a document: what its copies have given when the virtual time reaches the level.

    A copy gives its words from its virtual start on, ``weight`` words per unit of time.
    """
    given = [F.floor((F.col("level") - F.col("virtual_start") - e * F.col("lap")) * F.col("weight") + 1e-6).cast("long") for e in range(epochs)]
    parts = [F.least(F.col("size"), F.greatest(F.lit(0).cast("long"), x)) for x in given]
    return sum(parts[1:], parts[0])


def whole_copies(epochs: int = 2):
    """Copies of a document in a mix of whole documents: those whose middle is served before the level."""
    middle = F.col("virtual_start") + F.col("size") / 2 / F.col("weight")
    parts = [F.when(middle + e * F.col("lap") <= F.col("level"), 1).otherwise(0) for e in range(epochs)]
    return sum(parts[1:], parts[0])


def _timed(queue: DataFrame) -> DataFrame:
    """Add virtual_start and virtual_finish of a document's first copy, and lap, the time until its next one."""
    at = lambda x: x / F.col("weight")
    return queue.withColumns({"virtual_start": at(F.col("before")), "virtual_finish": at(F.col("before") + F.col("size")), "lap": at(F.col("source_size"))})


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = 1.5, epochs: int = 2, seed: int = 0) -> DataFrame:
    """One row per document with the words the mix takes of it."""
    return _timed(fair_queue(docs, weights, budget, epochs, seed)).withColumn("taken", taken_words(epochs))


def served(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = 1.5, epochs: int = 2, seed: int = 0) -> DataFrame:
    """The documents of the mix, whole, once for each copy taken, in the order in which the queue serves them.

    A document without words costs nothing and is served once. Texts are shuffled to
    meet their copies and once more for the order; all sums run on narrow rows. Rows with
    equal id, text and source are served from one of them, as often as all together.
    """
    queue = _timed(fair_queue(docs.select("doc_id", "source", "text"), weights, budget, epochs, seed))
    copies = F.when(F.col("size") == 0, 1).otherwise(whole_copies(epochs))
    times = F.transform(F.sequence(F.lit(0), F.col("copies") - 1), lambda e: F.col("virtual_start") + e * F.col("lap"))
    keys = ["id", "th", "src"]
    plan = queue.withColumn("copies", copies).filter("copies > 0").select(*_identity("doc_id", F.col("text_hash"), "source"), F.explode(times).alias("time"))
    rows = docs.select(F.struct("*").alias("row")).select("row", *_identity("row.doc_id", F.xxhash64("row.text"), "row.source"))
    one = rows.withColumn("nth", F.row_number().over(Window.partitionBy(*keys).orderBy(*keys))).filter("nth = 1")
    return plan.join(one, keys).orderBy("time", "id", "th").select("row.*")


def _identity(doc_id: str, text_hash, source: str):
    return F.coalesce(doc_id, F.lit(-(1 << 63))).alias("id"), text_hash.alias("th"), F.coalesce(F.concat(F.lit("s"), source), F.lit("null")).alias("src")


def op7_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mix(documents(spark, sf_dir).select("doc_id", "source", "text"))
    return out.select("doc_id", "size", "source_size", "target", "taken", "source", "virtual_start", "virtual_finish", "level")
