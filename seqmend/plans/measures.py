"""Measures of a repair against the truth: s_o the truth, s_e the damaged, s_r the repaired string."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BANDS = (0.0, 0.2, 0.4, 0.6, 0.8)


def damaged() -> Column:
    return F.col("s_e") != F.col("s_o")


def improve_rate() -> Column:
    """Share of the damage undone; negative where the repair did harm; null where there was none. All and nothing need no distances."""
    before = F.levenshtein("s_o", "s_e")
    rest = F.when(before > 0, 1 - F.levenshtein("s_o", "s_r") / before)
    return F.when(~damaged(), None).when(F.col("s_r") == F.col("s_o"), 1.0).when(F.col("s_r") == F.col("s_e"), 0.0).otherwise(rest)


def accuracy(df: DataFrame, *by: str) -> DataFrame:
    """Per group: damaged strings, the share restored exactly, the mean improve rate, and the share that no pattern can notice."""
    exact = F.when(F.col("s_r") == F.col("s_o"), 1.0).otherwise(0.0)
    rows = df.filter(damaged())
    quiet = [F.avg(F.when(F.col("cost") == 0, 1.0).otherwise(0.0)).alias("unnoticed")] if "cost" in df.columns else []
    return rows.groupBy(*by).agg(F.count(F.lit(1)).alias("damaged"), F.avg(exact).alias("accuracy"), F.avg(improve_rate()).alias("mean_improve_rate"), *quiet)


def precision_recall(df: DataFrame, level: str = "entry") -> DataFrame:
    """Entry level: strings changed and strings damaged. Position level: edits that the repair and the damage share."""
    if level == "entry":
        changed, hit = F.col("s_r") != F.col("s_e"), damaged()
        return df.agg(
            (F.count_if(changed & hit) / F.nullif(F.count_if(changed), F.lit(0))).alias("precision"),
            (F.count_if(changed & hit) / F.nullif(F.count_if(hit), F.lit(0))).alias("recall"),
        )
    if level != "position":
        raise ValueError("level is entry or position")
    # edits of a repair that lead towards the truth: (damage + edits - what is left) / 2
    before, edits, left = F.levenshtein("s_o", "s_e"), F.levenshtein("s_e", "s_r"), F.levenshtein("s_o", "s_r")
    good = F.sum((before + edits - left) / 2)
    return df.agg((good / F.nullif(F.sum(edits), F.lit(0))).alias("precision"), (good / F.nullif(F.sum(before), F.lit(0))).alias("recall"))


def improve_histogram(df: DataFrame) -> DataFrame:
    """Share of damaged strings in each band of the improve rate; band -1 is harm."""
    rate = F.round(improve_rate(), 9)
    band = F.when(rate < 0, -1).otherwise(sum((F.when(rate >= b, 1).otherwise(0) for b in BANDS[1:]), F.lit(0)))
    rows = df.filter(damaged()).select(band.alias("band")).groupBy("band").agg(F.count(F.lit(1)).alias("n"))
    total = rows.agg(F.sum("n").alias("t"))
    return rows.crossJoin(F.broadcast(total)).select("band", "n", (F.col("n") / F.col("t")).alias("share"))


def fit_accuracy_model(points: DataFrame) -> DataFrame:
    """For rows (mu, length, accuracy): p_a of accuracy = p_a ^ (mu * length), and how well it fits."""
    x, y = F.col("mu") * F.col("length"), F.log("accuracy")
    rows = points.filter("accuracy > 0")
    return rows.agg(F.exp(F.sum(x * y) / F.sum(x * x)).alias("p_a"), F.regr_r2(y, x).alias("r2"))


def linearity(points: DataFrame, x: str, y: str) -> DataFrame:
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))


def audit(before: DataFrame, after: DataFrame, key: str, col: str) -> DataFrame:
    """What became of each row, keys unique on both sides: same, changed, lost or new. A null text is a text of its own."""
    old = before.select(key, F.col(col).alias("before"), F.lit(True).alias("_old"))
    new = after.select(key, F.col(col).alias("after"), F.lit(True).alias("_new"))
    state = F.when(F.col("_old").isNull(), "new").when(F.col("_new").isNull(), "lost").when(F.col("before").eqNullSafe(F.col("after")), "same").otherwise("changed")
    return old.join(new, key, "full_outer").select(key, "before", "after", state.alias("state"))
