"""Values for the tokens that a structural repair inserts or replaces.

The nearest value of the token's closed set competes with the surest rule on the record's
other tokens. A rule replaces the nearest value only if its confidence is strictly larger
than the share of the text that the nearest value keeps.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

METHODS = ("edit", "rules", "combined")


def nearest_value(text: Column | str, values: list[str]) -> Column:
    """struct(d, v): the nearest of a small set of values, the smaller value on ties; null for null."""
    text = F.col(text) if isinstance(text, str) else text
    each = F.transform(F.array(*map(F.lit, sorted(values))), lambda v: F.struct(F.levenshtein(text, v).alias("d"), v.alias("v")))
    return F.when(text.isNotNull(), F.array_min(each))


def gamma(text: Column | str, distance: Column) -> Column:
    """Share of the text that survives a change of so many letters; negative if more than all; null for an empty text."""
    n = F.length(text)
    return F.when(n > 0, 1 - distance / n)


def gamma_all(text: Column | str, values: list[str]) -> Column:
    text = F.col(text) if isinstance(text, str) else text
    return F.map_from_arrays(F.array(*map(F.lit, values)), F.array(*[gamma(text, F.levenshtein(text, F.lit(v))) for v in values]))


def nearest_value_join(df: DataFrame, key: str, text: str, values: DataFrame, value: str, most: int = 2, q: int = 2) -> DataFrame:
    """df with value and distance of the nearest of many values, however far; the smaller value on ties.

    Values within ``most`` edits are looked for first: candidates share a q-gram with the text
    and lie in its length window; texts too short for a certain common q-gram meet all values
    of their length window. Different texts that find none there are compared with all values.
    """
    def grams(c: str) -> Column:
        padded = F.concat(F.lit("\u0001"), F.col(c), F.lit("\u0002"))
        return F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), F.length(padded) - q + 1)), lambda p: F.substring(padded, p, F.lit(q))))

    texts, vals = df.select(key, text).filter(F.col(text).isNotNull()), values.select(F.col(value).alias("_v")).distinct()
    safe = F.length(text) + 2 - q + 1 > q * most  # so many edits cannot touch every q-gram
    near = texts.filter(safe).select(key, text, F.explode(grams(text)).alias("_g")).join(vals.select("_v", F.explode(grams("_v")).alias("_g")), "_g").select(key, text, "_v")
    short = texts.filter(~safe).withColumn("_n", F.explode(F.sequence(F.greatest(F.lit(0), F.length(text) - most), F.length(text) + most))).join(vals.withColumn("_n", F.length("_v")), "_n").select(key, text, "_v")
    met = near.unionByName(short).filter(F.abs(F.length(text) - F.length("_v")) <= most).distinct()
    close = met.withColumn("_d", F.levenshtein(text, "_v", most)).filter("_d >= 0")
    best = close.groupBy(key).agg(F.min(F.struct("_d", "_v")).alias("_b"))
    far = texts.join(best, key, "left_anti")
    all_met = far.select(F.col(text).alias("_t")).distinct().crossJoin(vals.filter("_v is not null"))
    farthest = all_met.groupBy("_t").agg(F.min(F.struct(F.levenshtein("_t", "_v").alias("_d"), "_v")).alias("_b"))
    best = best.unionByName(far.join(farthest, F.col(text) == F.col("_t")).select(key, "_b").distinct())
    return df.join(best.select(key, F.col("_b._v").alias("value"), F.col("_b._d").alias("distance")), key, "left")


def discretize(col: Column | str, bounds: list[float]) -> Column:
    """Label of the bin between explicit bounds: b0 below the first."""
    col = F.col(col) if isinstance(col, str) else col
    found = sum((F.when(col >= b, 1).otherwise(0) for b in sorted(bounds)), F.lit(0))
    return F.when(col.isNotNull(), F.concat(F.lit("b"), found.cast("string")))


def equal_width(low: float, high: float, bins: int) -> list[float]:
    return [low + (high - low) * k / bins for k in range(1, bins)]


def quantiles(df: DataFrame, col: str, bins: int = 10, error: float = 0.001) -> list[float]:
    return sorted(set(df.approxQuantile(col, [k / bins for k in range(1, bins)], error)))


def choose_value(op: Column, text: Column, nearest: Column, rule_value: Column, rule_confidence: Column, fallback: Column | None = None, method: str = "combined") -> Column:
    """Value of a token: op is S (text is what stood there), I (nothing stood there) or N (kept)."""
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}, not {method!r}")
    fallback = F.lit(None).cast("string") if fallback is None else fallback
    inserted = fallback if method == "edit" else F.coalesce(rule_value, fallback)
    blank = F.coalesce(F.length(text), F.lit(0)) == 0
    if method == "edit":
        replaced = nearest["v"]
    elif method == "rules":
        replaced = F.coalesce(rule_value, text)
    else:
        replaced = F.when(rule_confidence > gamma(text, nearest["d"]), rule_value).otherwise(nearest["v"])
    return F.when(op == "N", text).when((op == "I") | blank, inserted).when(op == "S", replaced)


def value_targets(repaired: DataFrame, key: str, script: str = "script") -> DataFrame:
    """One row for every inserted or replaced token: key, step, op, pos, sym, old."""
    changed = repaired.select(key, F.posexplode(script).alias("step", "e")).filter(F.col("e.op").isin("I", "S"))
    return changed.select(key, "step", "e.op", "e.pos", "e.sym", "e.old")


def render(values: Column | str, separator: str = "") -> Column:
    return F.array_join(values, separator)
