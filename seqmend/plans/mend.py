"""The two stages together: structure first, then values of what it inserted or replaced."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F

from ..functions.automaton import Automaton, compile_pattern
from ..functions.lexer import TokenType, encoded
from ..operators.rules import best_rule, fp_rules, to_items
from ..operators.structural import mend_structure
from ..operators.values import METHODS, choose_value, nearest_value


#: So many rules go into the plan as literals; a larger set is joined (fields) or an error (tokens), never cut.
MOST_RULES = 5_000


@dataclass(frozen=True)
class Field:
    """A token of a record: its letter in the pattern, its name, and its closed set of values (None: open)."""

    letter: str
    name: str
    values: tuple[str, ...] | None = None


def _entry(letter: str):
    """The step of a script that gives a letter; letters of a record don't repeat."""
    return F.get(F.filter("script", lambda e: e["sym"] == letter), F.lit(0))


def mend_fields(df: DataFrame, key: str, fields: list[Field], rules: DataFrame | None = None, method: str = "combined") -> DataFrame:
    """Repair the columns named by fields: each holds a token's text, null if it was lost.

    The letters of the tokens that are there, unknown values as ``?``, go through structural
    repair; every token it inserts or replaces gets a value. Rules are mined from rows that
    conform; up to ``MOST_RULES`` of them are literals of the plan and no row is shuffled, more
    are joined by the items of a row. Returns df with fixed_<name>, cost and the operation
    op_<name> of each field.
    """
    pattern = compile_pattern(" ".join(f.letter for f in fields), "token")
    letters = []
    for f in fields:
        c = F.col(f.name)
        known = c.isin(list(f.values)) if f.values else c.isNotNull()
        letters.append(F.when(c.isNull(), "").when(known, f.letter).otherwise("?"))
    shaped = df.withColumn("_s", F.concat(*letters)).withColumn("_items", to_items([f.name for f in fields if f.values]))
    if rules is None:
        rules = fp_rules(shaped.filter(F.col("_s") == "".join(f.letter for f in fields)).select(F.col("_items").alias("items")))
    out = mend_structure(shaped, "_s", pattern)
    for f in fields:
        out = out.withColumn(f"op_{f.name}", _entry(f.letter)["op"])
    ranked = surest_first(rules) if method != "edit" else []
    for f in fields:
        if not f.values:
            out = out.withColumn(f"fixed_{f.name}", F.col(f.name))
            continue
        own = F.array(*[F.concat(F.lit(f"{g.name}="), F.col(g.name)) for g in fields if g.values and g is not f])
        context = F.filter(F.array_compact(own), lambda x: x.isNotNull())
        if ranked is None:
            out = best_rule(out.withColumn("_c", context), key, "_c", rules, f.name).withColumn("_rule", F.struct(F.col("rule_value").alias("v"), F.col("rule_confidence").alias("c"))).drop("_c", "rule_value", "rule_confidence")
        else:
            out = out.withColumn("_rule", first_held(packed(ranked, f.name), context))
        value = choose_value(F.col(f"op_{f.name}"), F.col(f.name), nearest_value(f.name, list(f.values)), F.col("_rule.v"), F.col("_rule.c"), method=method)
        out = out.withColumn(f"fixed_{f.name}", value).drop("_rule")
    return out.drop("_s", "_items", "repaired", "status", "script")


# --- records as lists of tokens, which may repeat

RULE = "struct<r:int,a:array<string>,v:string,c:double>"
FALLBACKS = ("null", "mode", "error")


def _named(types: list[TokenType], sym: Column) -> Column:
    """Name of a token that has a closed set of several values; null for others."""
    name = F.lit(None).cast("string")
    for t in types:
        if t.values is not None and len(t.values) > 1:
            name = F.when(sym == t.letter, t.name).otherwise(name)
    return name


def _context(tokens: Column, at: Column, types: list[TokenType], near: int) -> Column:
    """Items "name@offset=text" of the known tokens up to ``near`` places before or after place ``at`` (from 0), without its own."""
    first = F.greatest(at - near, F.lit(0))
    around = F.slice(tokens, first + 1, at + near - first + 1)
    items = F.transform(around, lambda t, k: F.when((first + k != at) & t["text"].isNotNull(), F.concat(_named(types, t["sym"]), F.lit("@"), (first + k - at).cast("string"), F.lit("="), t["text"])))
    return F.array_distinct(F.array_compact(items))


def token_items(df: DataFrame, tokens: str, types: list[TokenType], targets: list[str], near: int) -> DataFrame:
    """Item sets to mine: one row for each token of a target's name, with the items around it and its own."""
    rows = df.select(tokens, F.posexplode(tokens).alias("_at", "_t"))
    own = rows.withColumn("_name", _named(types, F.col("_t.sym"))).filter(F.col("_name").isin(targets))
    mine = F.array(F.concat("_name", F.lit("="), F.col("_t.text")))
    return own.select(F.array_distinct(F.concat(mine, _context(F.col(tokens), F.col("_at"), types, near))).alias("items"))


def surest_first(rules: DataFrame) -> list[Row] | None:
    """The rules in the order in which they are tried, or None if there are too many for a plan."""
    order = [F.desc("confidence"), F.desc("support"), F.size("antecedent"), "consequent"]
    rows = rules.orderBy(*order).limit(MOST_RULES + 1).collect()
    return rows if len(rows) <= MOST_RULES else None


def packed(rows: list[Row], name: str, values: tuple[str, ...] | None = None) -> Column | None:
    """The rules for one token as one literal map from the first item of an antecedent ("" if it has none) to (r, a, v, c): rank, antecedent, value and confidence; None if it has none."""
    parts = [{"a": r["antecedent"], "v": r["consequent"].split("=", 1)[1], "c": float(r["confidence"])} for r in rows if r["token"] == name]
    own: dict[str, list] = {}
    for rank, x in enumerate(x for x in parts if values is None or x["v"] in values):
        own.setdefault(x["a"][0] if x["a"] else "", []).append({"r": rank, **x})
    # one string that Spark folds: a node for each rule would be analysed again with every column added
    return F.from_json(F.lit(json.dumps(own)), f"map<string,array<{RULE}>>") if own else None


def bound(value: Column, use) -> Column:
    """use(value), with value worked out one time however often it is named there."""
    return F.transform(F.array(value), use)[0]


def first_held(rules: Column | None, context: Column) -> Column:
    """The first of packed rules whose antecedent the context holds: only rules that begin with one of its items are looked at."""
    if rules is None:
        return F.lit(None).cast(RULE)

    def held(items: Column) -> Column:
        met = F.flatten(F.array_compact(F.transform(F.array_distinct(F.concat(F.array(F.lit("")), items)), lambda i: F.try_element_at(rules, i))))
        return F.array_min(F.filter(met, lambda r: F.size(F.array_except(r["a"], items)) == 0))

    return bound(context, held)


def modes(df: DataFrame, tokens: str, types: list[TokenType]) -> dict[str, str]:
    """The commonest text of each type with a closed set, the smaller one on ties: a row for each type."""
    rows = df.select(F.explode(tokens).alias("t")).select(_named(types, F.col("t.sym")).alias("name"), F.col("t.text").alias("text")).filter("name is not null and text is not null")
    counts = rows.groupBy("name", "text").agg(F.count(F.lit(1)).alias("n"))
    return {r["name"]: r["v"] for r in counts.groupBy("name").agg(F.min(F.struct((-F.col("n")).alias("n"), F.col("text").alias("v")))["v"].alias("v")).collect()}


def mend_tokens(df: DataFrame, tokens: str, automaton: Automaton, types: list[TokenType], rules: DataFrame | None = None, train_on: DataFrame | None = None, method: str = "combined", fallback: str = "null", near: int = 2, algorithm: str = "exact") -> DataFrame:
    """Both stages on records of tokens (sym, text), however often a type occurs in them.

    The letters go through structural repair. A token that it replaces gets the nearest value
    of its type's closed set or the value of the surest rule whose items stand within ``near``
    places; one that it inserts gets the rule's value, else by ``fallback`` nothing (null), the
    commonest value (mode), or the query fails (error). A type with one value gets that. Rules
    come from ``rules`` or are mined around each token of ``train_on``, by default the rows
    that conform. Returns df with mended (tokens), cost, status and script; no row is shuffled.
    """
    if fallback not in FALLBACKS or method not in METHODS:
        raise ValueError(f"fallback is one of {FALLBACKS}, method one of {METHODS}")
    closed = [t for t in types if t.values is not None and len(t.values) > 1]
    clean = train_on if train_on is not None else df.filter(encoded(tokens).rlike(f"^(?:{automaton.regex})\\z"))
    if rules is None and method != "edit" and closed:
        rules = fp_rules(token_items(clean, tokens, types, [t.name for t in closed], near))
    ranked = surest_first(rules) if rules is not None and method != "edit" else []
    if ranked is None:
        raise ValueError(f"more than {MOST_RULES} rules: raise the support or mine fewer tokens")
    held = {t.name: packed(ranked, t.name, t.values) for t in types}
    common = modes(clean, tokens, types) if fallback == "mode" else {}
    out = mend_structure(df.withColumn("_enc", encoded(tokens)), "_enc", automaton, algorithm)

    def given(e: Column) -> Column:
        text = F.get(F.col(tokens), e["pos"] - 1)["text"]
        return F.struct(e["op"].alias("op"), e["sym"].alias("sym"), F.when(e["op"] == "N", text).alias("text"), F.when(e["op"] == "S", text).alias("old"))

    steps = F.transform(F.filter("script", lambda e: e["op"] != "D"), given)

    def chosen(step: Column, rest: Column):
        return lambda x: choose_value(step["op"], step["old"], x["near"], x["rule"]["v"], x["rule"]["c"], rest, method)

    def filled(steps: Column) -> Column:
        def value(step: Column, at: Column) -> Column:
            found = step["text"]
            for t in types:
                if t.values is not None and len(t.values) == 1:
                    new = F.lit(t.values[0])
                else:
                    rest = F.lit(common[t.name]) if t.name in common else F.raise_error(F.lit(f"no value for {t.name}")).cast("string") if fallback == "error" else F.lit(None).cast("string")
                    rule = first_held(held[t.name], _context(steps, at, types, near))
                    near_by = nearest_value(step["old"], list(t.values)) if t.values else F.struct(F.lit(None).cast("int").alias("d"), F.lit(None).cast("string").alias("v"))
                    new = bound(F.struct(near_by.alias("near"), rule.alias("rule")), chosen(step, rest))
                found = F.when((step["op"] != "N") & (step["sym"] == t.letter), new).otherwise(found)
            return F.struct(step["sym"].alias("sym"), found.alias("text"))

        return F.transform(steps, value)

    mended = F.when(F.col("script").isNotNull(), F.transform(F.array(steps), filled)[0])
    return out.withColumn("mended", mended).drop("_enc", "repaired")
