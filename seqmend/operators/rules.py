"""Association rules with one consequent, mined from the items "token=value" of records."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MIN_SUPPORT, MIN_CONFIDENCE, MAX_LENGTH = 0.01, 0.5, 3


def to_items(columns: list[str]) -> Column:
    """Items of a record; a token without a value has none. Tokens don't repeat, so neither do items."""
    return F.array_compact(F.array(*[F.when(F.col(c).isNotNull(), F.concat(F.lit(f"{c}="), F.col(c))) for c in columns]))


def apriori(df: DataFrame, items: str = "items", min_support: float = MIN_SUPPORT, max_length: int = MAX_LENGTH) -> DataFrame:
    """Frequent item sets level by level: (itemset, n, support).

    Candidates of a level join two sets with a common beginning, and stay if all their
    subsets are frequent. Only whether a level is empty comes to the driver.
    """
    rows = df.select(F.array_sort(F.array_distinct(items)).alias("items"))
    total = rows.count()
    least = min_support * total
    level = rows.select(F.explode("items").alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least).select(F.array("i").alias("itemset"), "n")
    found = level
    for length in range(2, max_length + 1):
        if level.isEmpty():
            break
        head = F.slice("itemset", 1, length - 2)
        left, right = level.select(head.alias("h"), F.element_at("itemset", -1).alias("x")), level.select(head.alias("h"), F.element_at("itemset", -1).alias("y"))
        joined = left.join(right, "h").filter("x < y").select(F.concat("h", F.array("x", "y")).alias("itemset"))
        subsets = joined.select("itemset", F.explode(F.transform("itemset", lambda x: F.array_remove(F.col("itemset"), x))).alias("s"))
        known = subsets.join(level.select(F.col("itemset").alias("s")), "s", "left_semi").groupBy("itemset").agg(F.count(F.lit(1)).alias("k")).filter(F.col("k") == length)
        # a record meets a candidate at its first item only
        met = rows.select("items", F.explode("items").alias("f")).join(known.select("itemset", F.col("itemset")[0].alias("f")), "f")
        level = met.filter(F.size(F.array_except("itemset", "items")) == 0).groupBy("itemset").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least)
        found = found.union(level)
    return found.withColumn("support", F.col("n") / F.lit(max(1, total)))


def rules_of(itemsets: DataFrame, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """antecedent, consequent, token, support, confidence of the rules that frequent sets give."""
    split = itemsets.filter(F.size("itemset") > 1).select("itemset", "n", "support", F.explode("itemset").alias("consequent"))
    split = split.withColumn("antecedent", F.array_remove("itemset", F.col("consequent")))
    known = itemsets.select(F.col("itemset").alias("antecedent"), F.col("n").alias("m"))
    out = split.join(known, "antecedent").withColumn("confidence", F.col("n") / F.col("m")).filter(F.col("confidence") >= min_confidence)
    return out.select("antecedent", "consequent", F.substring_index("consequent", "=", 1).alias("token"), "support", "confidence")


def fp_rules(df: DataFrame, items: str = "items", min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, max_length: int = MAX_LENGTH) -> DataFrame:
    """The same rules by pattern growth, for large tables."""
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol=items, minSupport=min_support, minConfidence=min_confidence).fit(df.select(items))
    rules = model.associationRules.filter(F.size("antecedent") < max_length)
    return rules.select(F.array_sort("antecedent").alias("antecedent"), F.col("consequent")[0].alias("consequent"), F.substring_index(F.col("consequent")[0], "=", 1).alias("token"), "support", "confidence")


def rules_for(rules: DataFrame, token: str) -> DataFrame:
    return rules.filter(F.col("token") == token)


def rule_measures(df: DataFrame, antecedent: str, consequent: str) -> DataFrame:
    """Support and confidence of every value pair of two tokens."""
    pairs = df.groupBy(antecedent, consequent).agg(F.count(F.lit(1)).alias("n"))
    sides = df.groupBy(antecedent).agg(F.count(F.lit(1)).alias("m"))
    total = df.agg(F.count(F.lit(1)).alias("t"))
    return pairs.join(sides, antecedent).crossJoin(F.broadcast(total)).select(antecedent, consequent, (F.col("n") / F.col("t")).alias("support"), (F.col("n") / F.col("m")).alias("confidence"))


#: Rules are joined as a broadcast up to so many; more of them are shuffled.
BROADCAST_RULES = 100_000


def best_rule(df: DataFrame, key: str, context: str, rules: DataFrame, token: str) -> DataFrame:
    """df with rule_value and rule_confidence: of the rules for token whose antecedent the context holds, the surest.

    Ties: support, then the shorter antecedent, then the value.
    """
    own = rules_for(rules, token).select("antecedent", F.col("antecedent")[0].alias("_first"), F.substring_index("consequent", "=", -1).alias("_value"), "support", "confidence")
    if own.limit(BROADCAST_RULES + 1).count() <= BROADCAST_RULES:
        own = F.broadcast(own)
    met = df.select(key, context, F.explode(context).alias("_first")).join(own, "_first").filter(F.size(F.array_except("antecedent", context)) == 0)
    order = F.struct(F.col("confidence"), F.col("support"), -F.size("antecedent"))
    ranked = met.groupBy(key, "_value").agg(F.max(order).alias("_o"))
    top = ranked.groupBy(key).agg(F.min(F.struct((-F.col("_o")["confidence"]).alias("c"), (-F.col("_o")["support"]).alias("s"), (-F.col("_o").getField("col3")).alias("l"), F.col("_value").alias("v"))).alias("_t"))
    return df.join(top.select(key, F.col("_t.v").alias("rule_value"), (-F.col("_t.c")).alias("rule_confidence")), key, "left")
