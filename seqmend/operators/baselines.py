"""What the repair is compared with: dependencies alone, brute force, token-level edit distance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.automaton import Automaton, enumerate_language


def dependencies(automaton: Automaton) -> dict[str, str]:
    """Symbols that are always followed by one and the same symbol."""
    after: dict[str, set] = {}
    for s in range(1, automaton.states):
        own = after.setdefault(automaton.symbols[s].emit, set())
        own |= {automaton.symbols[q].emit for q in automaton.succs[s]} | ({None} if s in automaton.finals else set())
    return {a: next(iter(b)) for a, b in after.items() if len(b) == 1 and None not in b}


def derive_dependencies(spark: SparkSession, automaton: Automaton) -> DataFrame:
    return spark.createDataFrame(sorted(dependencies(automaton).items()), "lhs string, rhs string")


def observed_dependencies(rows: DataFrame, col: str, automaton: Automaton) -> DataFrame:
    """Symbols that are followed by one and the same symbol wherever they stand in the given strings: lhs, rhs, n places, and whether the pattern asks for it; those of the pattern alone with n = 0."""
    texts = rows.filter(F.col(col).isNotNull()).groupBy(col).agg(F.count(F.lit(1)).alias("n"))  # each different string once
    pairs = texts.filter(F.length(col) > 0).select("n", F.explode(F.transform(F.sequence(F.lit(1), F.length(col)), lambda p: F.struct(F.substring(col, p, F.lit(1)).alias("a"), F.substring(col, p + 1, F.lit(1)).alias("b")))).alias("x"))
    seen = pairs.groupBy(F.col("x.a").alias("lhs")).agg(F.min("x.b").alias("rhs"), F.max("x.b").alias("_last"), F.sum("n").alias("n")).filter("rhs = _last and rhs != ''").drop("_last")
    known = derive_dependencies(rows.sparkSession, automaton).withColumn("in_pattern", F.lit(True))
    return seen.join(F.broadcast(known), ["lhs", "rhs"], "full_outer").select("lhs", "rhs", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("in_pattern", F.lit(False)).alias("in_pattern"))


def dependency_only(col: Column | str, automaton: Automaton, mode: str = "cascade") -> Column:
    """Overwrite each item that follows a determining one; never insert, never delete.

    ``window`` looks at the neighbours as given, ``cascade`` at what it has just written.
    """
    if mode not in ("cascade", "window"):
        raise ValueError("mode is cascade or window")
    col = F.col(col) if isinstance(col, str) else col
    found = dependencies(automaton)
    lhs, rhs = F.lit("".join(found)), F.lit("".join(found.values()))

    def after(before: Column, own: Column) -> Column:
        at = F.when(F.length(before) == 1, F.position(before, lhs)).otherwise(0)
        return F.when(at > 0, F.substring(rhs, at, F.lit(1))).otherwise(own)

    if not found:
        return col
    letters = F.filter(F.split(col, ""), lambda c: c != "")
    if mode == "window":
        pairs = F.transform(F.sequence(F.lit(1), F.length(col)), lambda p: F.struct(F.substring(col, p - 1, F.when(p == 1, 0).otherwise(1)).alias("b"), F.substring(col, p, F.lit(1)).alias("o")))
        out = F.array_join(F.transform(pairs, lambda x: after(x["b"], x["o"])), "")
    else:
        start = F.lit("")
        out = F.aggregate(letters, start, lambda acc, c: F.concat(acc, after(F.substring(acc, F.greatest(F.length(acc), F.lit(1)), F.lit(1)), c)))
    return F.when(F.length(col) > 0, out).otherwise(col)


def brute_force(df: DataFrame, key: str, col: str, automaton: Automaton, longest: int) -> DataFrame:
    """Least distance to all words up to a length: for tests and tiny languages."""
    words = df.sparkSession.createDataFrame([(w,) for w in enumerate_language(automaton, longest)], "word string")
    return df.crossJoin(F.broadcast(words)).groupBy(key).agg(F.min(F.levenshtein(col, "word")).alias("cost"))


def item_distance(a: list, b: list) -> int:
    """Classical edit distance of two sequences of items."""
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row = row, [i]
        for j, y in enumerate(b, 1):
            row.append(min(row[-1] + 1, last[j] + 1, last[j - 1] + (x != y)))
    return row[-1]
