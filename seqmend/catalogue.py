"""Queries of the engine's own methods, and the SQL that checks them."""

from __future__ import annotations

import re
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from .functions.automaton import automaton_table, conforms
from .functions.lexer import encoded, lex, rendered
from .operators import baselines, rules, values
from .operators.structural import apply_script, cell_report, explain_column, mend_structure, native_distance, pattern_distance
from .plans import experiments as X
from .plans import measures
from .plans.mend import Field, mend_fields, mend_tokens, token_items
from .sources import records as R
from .sources.damage import corrupt, corrupt_values, length_group

DIGITS_AND_LETTERS = "0123456789abcdefghijklmnopqrstuvwxyz"
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
#: name -> carrier, alphabet of the damage, SQL of the carrier
CARRIERS = {
    "url": (R.urls, X.LETTERS, O.URLS),
    "customer_name": (partial(R.names, of="customer"), "0123456789", O.CUSTOMERS),
    "supplier_name": (partial(R.names, of="supplier"), "0123456789", O.SUPPLIERS),
    "order_date": (R.order_dates, "0123456789", O.DATES),
    "props": (R.event_props, "0123456789abc", O.PROPS),
    "role_string": (R.role_strings, "suax", O.ROLES),
    "session": (R.sessions, "ecpvs", O.SESSIONS),
    "shipment_rule": (R.shipment_strings, "APSYDTZ[O:V;]E", O.SHIPMENTS),
    "catalogue": (R.catalogue_lines, "K:NYT/E", O.CATALOGUE),
}
#: Carriers that an aggregation makes; the others keep the partitions of their files.
GROUPED = ("role_string", "session", "shipment_rule", "catalogue")
MU = 0.1
QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def dirty(spark: SparkSession, d: str, name: str) -> DataFrame:
    """(id, s_o, s_e) of a carrier; the sessions are dirty as they are."""
    make, alphabet, _ = CARRIERS[name]
    rows = R.dealt(make(spark, d)) if name in GROUPED else make(spark, d)
    return rows.withColumn("s_e", F.col("s_o")) if name == "session" else corrupt(rows, "id", "s_o", MU, alphabet=alphabet)


def dirty_sql(name: str) -> str:
    _, alphabet, sql = CARRIERS[name]
    return f"SELECT id, s_o, s_o AS s_e FROM ({sql})" if name == "session" else O.corrupted(sql, MU, "LRD", alphabet)


def distance_sql(name: str) -> str:
    template = {"customer_name": "Customer#999999999", "supplier_name": "Supplier#999999999", "order_date": "9999-99-99"}.get(name)
    if template:
        return O.collapsed(dirty_sql(name), template)
    if name == "role_string":
        return O.by_words(dirty_sql(name), R.automaton(name), 12)
    return O.distances(dirty_sql(name), R.automaton(name))


def flagship(spark: SparkSession, d: str) -> DataFrame:
    rows = corrupt(R.urls(spark, d), "id", "s_o", 0.05)
    return mend_structure(rows, "s_e", R.automaton("url")).select("id", "s_o", "s_e", "repaired", "cost", "status", F.to_json("script").alias("script"))


# --- distances and repairs of every carrier

for _name in [n for n in CARRIERS if n != "url"]:
    QUERIES[f"distance_{_name}"] = lambda s, d, n=_name: dirty(s, d, n).select("id", pattern_distance("s_e", R.automaton(n)).alias("cost"))
    QUERIES[f"repair_{_name}"] = lambda s, d, n=_name: _repair_facts(dirty(s, d, n), n)
    SQL[f"distance_{_name}"] = distance_sql(_name)
    SQL[f"repair_{_name}"] = f"SELECT id, cost, cost AS edits, true AS conforms FROM ({distance_sql(_name)})"
for _name in ("role_string", "props", "session", "catalogue"):
    QUERIES[f"distance_{_name}_native"] = lambda s, d, n=_name: dirty(s, d, n).select("id", native_distance("s_e", R.automaton(n)).alias("cost"))
    SQL[f"distance_{_name}_native"] = distance_sql(_name)


def _repair_facts(rows: DataFrame, name: str, **options) -> DataFrame:
    a = R.automaton(name)
    partitions = None if name in GROUPED and not options.get("dedup") else rows.sparkSession.sparkContext.defaultParallelism
    out = mend_structure(rows, "s_e", a, script=False, partitions=partitions, **options)
    return out.select("id", "cost", F.levenshtein("s_e", "repaired").alias("edits"), conforms("repaired", a).alias("conforms"))


@query("repair_url")
def repair_url(s, d):
    return _repair_facts(dirty(s, d, "url"), "url")


@query("dedup_repair", f"SELECT id, cost, cost AS edits, true AS conforms FROM ({distance_sql('session')})")
def dedup_repair(s, d):
    return _repair_facts(dirty(s, d, "session"), "session", dedup=True)


@query("bounded_repair", f"SELECT id, CASE WHEN cost <= 1 THEN cost END AS cost, CASE WHEN cost = 0 THEN 'conform' WHEN cost <= 1 THEN 'repaired' ELSE 'unrepairable' END AS status FROM ({distance_sql('session')})")
def bounded_repair(s, d):
    return mend_structure(dirty(s, d, "session"), "s_e", R.automaton("session"), max_cost=1, script=False).select("id", "cost", "status")


@query("topk_costliest", f"SELECT id, cost FROM ({distance_sql('customer_name')}) ORDER BY cost DESC, id LIMIT 20")
def topk_costliest(s, d):
    return dirty(s, d, "customer_name").select("id", pattern_distance("s_e", R.automaton("customer_name")).alias("cost")).orderBy(F.desc("cost"), "id").limit(20)


@query("conforms_url", f"SELECT page_id AS id, regexp_full_match(url, {O.quoted(R.automaton('url').regex)}) AS ok FROM pages")
def conforms_url(s, d):
    return R.urls(s, d).select("id", conforms("s_o", R.automaton("url")).alias("ok"))


@query("corrupt_url", f"SELECT id, s_o, s_e FROM ({dirty_sql('url')})")
def corrupt_url(s, d):
    return dirty(s, d, "url")


@query("violations_by_status", f"SELECT CASE WHEN cost = 0 THEN 'conform' ELSE 'repaired' END AS status, count(*) AS n, CAST(sum(cost) AS BIGINT) AS edits FROM ({distance_sql('session')}) GROUP BY 1")
def violations_by_status(s, d):
    out = mend_structure(dirty(s, d, "session"), "s_e", R.automaton("session"), script=False)
    return out.groupBy("status").agg(F.count(F.lit(1)).alias("n"), F.sum("cost").alias("edits"))


@query("script_replay", f"SELECT id, true AS same, cost AS edits FROM ({distance_sql('catalogue')})")
def script_replay(s, d):
    out = mend_structure(dirty(s, d, "catalogue"), "s_e", R.automaton("catalogue"))
    return out.select("id", (apply_script("s_e", "script") == F.col("repaired")).alias("same"), F.size(F.filter("script", lambda e: e["op"] != "N")).alias("edits"))


@query("pruned_vs_exact", f"SELECT id, cost AS exact, true AS no_less FROM ({distance_sql('shipment_rule')})")
def pruned_vs_exact(s, d):
    a = R.automaton("shipment_rule")
    return dirty(s, d, "shipment_rule").select("id", pattern_distance("s_e", a).alias("exact"), pattern_distance("s_e", a, "pruned").alias("pruned")).select("id", "exact", (F.col("pruned") >= F.col("exact")).alias("no_less"))


@query("except_exact_pruned")
def except_exact_pruned(s, d):
    rows, a = dirty(s, d, "shipment_rule"), R.automaton("shipment_rule")
    one = lambda k: rows.select("id", pattern_distance("s_e", a, k).alias("cost"))
    return one("pruned").exceptAll(one("exact"))


def _cells_sql() -> str:
    a = R.automaton("shipment_rule")
    rows = ", ".join(f"({x})" for x in a.edge_depth)
    pruned = f"SELECT CAST(count(*) AS BIGINT) FROM s, range(1, 64) AS r(i), (VALUES {rows}) AS e(dis) WHERE n >= {a.max_tail_depth} AND i <= n AND dis > i + 1"
    return f"WITH s AS (SELECT length(s_o) AS n FROM ({O.SHIPMENTS})) SELECT CAST(sum(n) * {len(a.edges)} AS BIGINT) AS cells, ({pruned}) AS skipped, count(*) AS strings FROM s"


@query("pruned_cells", _cells_sql())
def pruned_cells(s, d):
    return cell_report(CARRIERS["shipment_rule"][0](s, d), "s_o", R.automaton("shipment_rule"))


@query("explain_example", O.matrix(f"SELECT DISTINCT s_o AS id, s_o AS s_e FROM ({O.SHIPMENTS})", R.automaton("shipment_rule"), "s_e"))
def explain_example(s, d):
    """The costs of every different shipment string, edge by edge."""
    return explain_column(R.shipment_strings(s, d), "s_o", R.automaton("shipment_rule"))


@query("sql_matrix", O.matrix(f"SELECT DISTINCT s_o AS id, s_o AS s_e FROM ({O.CATALOGUE})", R.automaton("catalogue"), "s_e"))
def sql_matrix(s, d):
    """The costs of a column of texts in SQL, by a table function beside each row."""
    from .functions.sql import register

    register(s, {"catalogue": R.automaton("catalogue")})
    R.catalogue_lines(s, d).select(F.col("s_o").alias("text")).distinct().createOrReplaceTempView("seqmend_catalogue")
    return s.sql("SELECT t.text, m.* FROM seqmend_catalogue AS t, LATERAL pattern_matrix_catalogue(t.text) AS m")


@query("automaton_edges")
def automaton_edges(s, d):
    out = None
    for k in R.SYNTHETIC:
        one = automaton_table(s, R.automaton(f"synthetic_{k}")).select(F.lit(k).alias("pattern"), "*")
        out = one if out is None else out.union(one)
    return out


@query("dependency_list", f"""WITH s AS (SELECT s_o, count(*) AS n FROM ({O.SHIPMENTS}) GROUP BY 1), p AS (SELECT n, s_o, unnest(range(1, length(s_o) + 1)) AS i FROM s),
    seen AS (SELECT substr(s_o, i, 1) AS lhs, max(substr(s_o, i + 1, 1)) AS rhs, CAST(sum(n) AS BIGINT) AS n FROM p GROUP BY 1 HAVING min(substr(s_o, i + 1, 1)) = max(substr(s_o, i + 1, 1)) AND max(substr(s_o, i + 1, 1)) <> '')
    SELECT lhs, rhs, coalesce(n, 0) AS n, coalesce(k, false) AS in_pattern FROM seen FULL JOIN (SELECT *, true AS k FROM (VALUES ('A','P'),('P','S'),('S','Y'),('Y','D'),('D','T'),('T','Z'),('Z','['),('O',':'),(':','V'),('V',';')) AS t(lhs, rhs)) USING (lhs, rhs)""")
def dependency_list(s, d):
    """Dependencies of the shipment rules as their strings show them, beside those that the pattern asks for."""
    return baselines.observed_dependencies(R.shipment_strings(s, d), "s_o", R.automaton("shipment_rule"))


_BEFORE = "CASE WHEN p = 1 THEN '' ELSE substr(s_e, p - 1, 1) END"
_RULE = " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in zip("APSYDTZO:V", "PSYDTZ[:V;"))
WINDOWED = f"SELECT id, s_o, s_e, array_to_string(list_transform(range(1, length(s_e) + 1), lambda p: CASE {_BEFORE} {_RULE} ELSE substr(s_e, p, 1) END), '') AS s_r FROM ({dirty_sql('shipment_rule')})"


@query("dependency_only_rule", f"SELECT id, s_r FROM ({WINDOWED})")
def dependency_only_rule(s, d):
    return _windowed(s, d).select("id", "s_r")


def _windowed(s, d):
    return dirty(s, d, "shipment_rule").withColumn("s_r", baselines.dependency_only("s_e", R.automaton("shipment_rule"), "window"))


@query("dependency_accuracy", f"SELECT count(*) AS damaged, round(avg(CASE WHEN s_r = s_o THEN 1.0 ELSE 0.0 END), 6) AS accuracy, round(avg(1 - levenshtein(s_o, s_r) / levenshtein(s_o, s_e)), 6) AS mean_improve_rate FROM ({WINDOWED}) WHERE s_e <> s_o")
def dependency_accuracy(s, d):
    return measures.accuracy(_windowed(s, d)).select("damaged", F.round("accuracy", 6).alias("accuracy"), F.round("mean_improve_rate", 6).alias("mean_improve_rate"))


@query("improve_rate_hist", f"""WITH r AS (SELECT round(1 - levenshtein(s_o, s_r) / levenshtein(s_o, s_e), 9) AS w FROM ({WINDOWED}) WHERE s_e <> s_o)
    SELECT CASE WHEN w < 0 THEN -1 WHEN w >= 0.8 THEN 4 WHEN w >= 0.6 THEN 3 WHEN w >= 0.4 THEN 2 WHEN w >= 0.2 THEN 1 ELSE 0 END AS band, count(*) AS n, round(count(*) / (SELECT count(*) FROM r), 6) AS share FROM r GROUP BY 1""")
def improve_rate_hist(s, d):
    return measures.improve_histogram(_windowed(s, d)).select("band", "n", F.round("share", 6).alias("share"))


@query("precision_recall", f"""SELECT round(count(*) FILTER (s_r <> s_e AND s_e <> s_o) / nullif(count(*) FILTER (s_r <> s_e), 0), 6) AS precision, round(count(*) FILTER (s_r <> s_e AND s_e <> s_o) / nullif(count(*) FILTER (s_e <> s_o), 0), 6) AS recall FROM ({WINDOWED})""")
def precision_recall(s, d):
    return measures.precision_recall(_windowed(s, d)).select(F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"))


@query("precision_recall_position")
def precision_recall_position(s, d):
    return measures.precision_recall(X.repaired(s, d, X.BASE), "position")


# --- values and rules

GEO_FIELDS = ["segment", "nation", "region"]
GEO_RULES = "WITH g AS ({geo}), t AS (SELECT count(*) AS t FROM g), n AS (SELECT nation, count(*) AS m FROM g GROUP BY 1)".replace("{geo}", O.GEO)


def _geo(s, d):
    return R.geography(s, d)


def _lost(s, d):
    """Regions with damaged or lost texts, by the customer's key."""
    hit = F.col("id") % 5
    return _geo(s, d).withColumn("truth", F.col("region")).withColumn("region", F.when(hit == 0, F.concat(F.substring("region", 1, 1), F.lit("x"), F.substring("region", 3, 20))).when(hit == 1, None).when(hit == 2, "zzz").otherwise(F.col("region")))


LOST = f"SELECT id, segment, nation, region AS truth, CASE id % 5 WHEN 0 THEN substr(region, 1, 1) || 'x' || substr(region, 3, 20) WHEN 1 THEN NULL WHEN 2 THEN 'zzz' ELSE region END AS region FROM ({O.GEO})"


def _region_values(s, d):
    return tuple(sorted(r[0] for r in R.table(s, d, "region").select("r_name").collect()))  # five rows by definition


@query("nearest_region", f"SELECT id, CAST(min(levenshtein(region, r_name)) AS INTEGER) AS distance, arg_min(r_name, (levenshtein(region, r_name), r_name)) AS value FROM ({LOST}) CROSS JOIN region WHERE region IS NOT NULL GROUP BY id")
def nearest_region(s, d):
    near = values.nearest_value("region", list(_region_values(s, d)))
    return _lost(s, d).filter("region is not null").select("id", near.alias("n")).select("id", F.col("n.d").alias("distance"), F.col("n.v").alias("value"))


@query("nearest_part_name_join", """WITH v AS (SELECT DISTINCT p_name AS v FROM part), q AS (SELECT p_partkey AS id, substr(p_name, 1, 2) || substr(p_name, 4) AS t FROM part)
    SELECT id, arg_min(v, (levenshtein(t, v), v)) FILTER (levenshtein(t, v) <= 2) AS value, CAST(min(levenshtein(t, v)) FILTER (levenshtein(t, v) <= 2) AS INTEGER) AS distance FROM q CROSS JOIN v GROUP BY id""")
def nearest_part_name_join(s, d):
    part = R.table(s, d, "part").select(F.col("p_partkey").alias("id"), "p_name")
    rows = part.select("id", F.concat(F.substring("p_name", 1, 2), F.expr("substring(p_name, 4)")).alias("t"))
    return values.nearest_value_join(rows, "id", "t", part, "p_name").select("id", "value", "distance")


@query("gamma_values", f"SELECT id, r_name AS value, round(1 - levenshtein(region, r_name) / length(region), 6) AS gamma FROM ({LOST}) CROSS JOIN region WHERE region IS NOT NULL")
def gamma_values(s, d):
    """What each region would keep of a customer's region as it is given, damaged or not."""
    each = _lost(s, d).filter("region is not null").select("id", F.explode(values.gamma_all("region", list(_region_values(s, d)))).alias("value", "gamma"))
    return each.select("id", "value", F.round("gamma", 6).alias("gamma"))


@query("discretize_price", "SELECT CASE WHEN p_retailprice >= 1500 THEN 'b2' WHEN p_retailprice >= 1200 THEN 'b1' ELSE 'b0' END AS bin, count(*) AS n FROM part GROUP BY 1")
def discretize_price(s, d):
    return R.table(s, d, "part").groupBy(values.discretize("p_retailprice", [1200.0, 1500.0]).alias("bin")).agg(F.count(F.lit(1)).alias("n"))


@query("discretize_quantity", "SELECT 'b' || CASE WHEN l_quantity >= 40 THEN 4 WHEN l_quantity >= 30 THEN 3 WHEN l_quantity >= 20 THEN 2 WHEN l_quantity >= 10 THEN 1 ELSE 0 END AS bin, count(*) AS n FROM lineitem GROUP BY 1")
def discretize_quantity(s, d):
    bounds = values.equal_width(0.0, 50.0, 5)
    return R.table(s, d, "lineitem").groupBy(values.discretize("l_quantity", bounds).alias("bin")).agg(F.count(F.lit(1)).alias("n"))


@query("rule_measures_geo", f"{GEO_RULES} SELECT nation, region, round(count(*) / any_value(t), 6) AS support, round(count(*) / any_value(m), 6) AS confidence FROM g JOIN n USING (nation), t GROUP BY nation, region")
def rule_measures_geo(s, d):
    return rules.rule_measures(_geo(s, d), "nation", "region").select("nation", "region", F.round("support", 6).alias("support"), F.round("confidence", 6).alias("confidence"))


def _items_sql(source: str, columns: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT id, '{c}=' || {c} AS i FROM ({source})" for c in columns)


def _itemsets_sql(source: str, columns: list[str]) -> str:
    return f"""WITH it AS ({_items_sql(source, columns)}), t AS (SELECT count(DISTINCT id) AS t FROM it),
      s1 AS (SELECT i AS itemset, count(*) AS n FROM it GROUP BY 1),
      s2 AS (SELECT a.i || '|' || b.i AS itemset, count(*) AS n FROM it a JOIN it b ON a.id = b.id AND a.i < b.i GROUP BY 1),
      s3 AS (SELECT a.i || '|' || b.i || '|' || c.i AS itemset, count(*) AS n FROM it a JOIN it b ON a.id = b.id AND a.i < b.i JOIN it c ON a.id = c.id AND b.i < c.i GROUP BY 1)
    SELECT itemset, n FROM (SELECT * FROM s1 UNION ALL SELECT * FROM s2 UNION ALL SELECT * FROM s3), t WHERE n >= 0.01 * t"""


def _pair_rules_sql(source: str, columns: list[str]) -> str:
    """Rules with one or two items before the arrow."""
    return f"""WITH it AS ({_items_sql(source, columns)}), t AS (SELECT count(DISTINCT id) AS t FROM it),
      s1 AS (SELECT i AS a, count(*) AS m FROM it GROUP BY 1),
      p AS (SELECT x.id, x.i || '|' || y.i AS a FROM it x JOIN it y ON x.id = y.id AND x.i < y.i),
      s2 AS (SELECT a, count(*) AS m FROM p GROUP BY 1),
      r AS (SELECT x.i AS a, y.i AS c, count(*) AS n FROM it x JOIN it y ON x.id = y.id AND x.i <> y.i GROUP BY 1, 2
            UNION ALL SELECT p.a, y.i, count(*) FROM p JOIN it y ON p.id = y.id AND NOT contains(p.a, y.i) GROUP BY 1, 2)
    SELECT a AS antecedent, c AS consequent, split_part(c, '=', 1) AS token, round(n / t, 6) AS support, round(n / m, 6) AS confidence
    FROM r JOIN (SELECT * FROM s1 UNION ALL SELECT * FROM s2) USING (a), t WHERE n >= 0.01 * t AND n >= 0.5 * m"""


def _flat(found: DataFrame) -> DataFrame:
    return found.select(F.array_join("antecedent", "|").alias("antecedent"), "consequent", "token", F.round("support", 6).alias("support"), F.round("confidence", 6).alias("confidence"))


@query("apriori_geo", _itemsets_sql(O.GEO, GEO_FIELDS))
def apriori_geo(s, d):
    found = rules.apriori(_geo(s, d).select(rules.to_items(GEO_FIELDS).alias("items")))
    return found.select(F.array_join("itemset", "|").alias("itemset"), "n")


@query("apriori_rules_geo", _pair_rules_sql(O.GEO, GEO_FIELDS))
def apriori_rules_geo(s, d):
    return _flat(rules.rules_of(rules.apriori(_geo(s, d).select(rules.to_items(GEO_FIELDS).alias("items")))))


@query("fp_rules_geo", _pair_rules_sql(O.GEO, GEO_FIELDS))
def fp_rules_geo(s, d):
    return _flat(rules.fp_rules(_geo(s, d).select(rules.to_items(GEO_FIELDS).alias("items"))))


CARDS = "SELECT doc_id AS id, lang, source, CAST(quality AS VARCHAR) AS quality, CAST(toxic AS VARCHAR) AS toxic FROM documents JOIN labels USING (doc_id)"


@query("rules_document_card", f"SELECT lang, quality, round(count(*) / any_value(t), 6) AS support, round(count(*) / any_value(m), 6) AS confidence FROM ({CARDS}) JOIN (SELECT lang, count(*) AS m FROM ({CARDS}) GROUP BY 1) USING (lang), (SELECT count(*) AS t FROM ({CARDS})) GROUP BY 1, 2")
def rules_document_card(s, d):
    return rules.rule_measures(R.document_cards(s, d), "lang", "quality").select("lang", "quality", F.round("support", 6).alias("support"), F.round("confidence", 6).alias("confidence"))


NATION_RULE = "SELECT l.id, l.nation, l.region, l.truth, n.r AS rule_value FROM ({lost}) l JOIN (SELECT n_name, r_name AS r FROM nation JOIN region ON n_regionkey = r_regionkey) n ON l.nation = n.n_name".format(lost=LOST)


def _ruled(s, d):
    clean = _geo(s, d).select(rules.to_items(["nation", "region"]).alias("items"))
    found = rules.fp_rules(clean, min_support=0.0001)
    return rules.best_rule(_lost(s, d).withColumn("context", rules.to_items(["nation"])), "id", "context", found, "region")


@query("best_rule_geo", f"SELECT id, rule_value, 1.0 AS rule_confidence FROM ({NATION_RULE})")
def best_rule_geo(s, d):
    return _ruled(s, d).select("id", "rule_value", F.round("rule_confidence", 6).alias("rule_confidence"))


@query("choose_value_geo", f"SELECT id, CASE WHEN region = truth THEN region ELSE rule_value END AS value FROM ({NATION_RULE}) WHERE region IS NOT NULL")
def choose_value_geo(s, d):
    near = values.nearest_value("region", list(_region_values(s, d)))
    rows = _ruled(s, d).filter("region is not null")
    return rows.select("id", values.choose_value(F.lit("S"), F.col("region"), near, F.col("rule_value"), F.col("rule_confidence")).alias("value"))


@query("insert_value_geo", f"SELECT id, rule_value AS value FROM ({NATION_RULE}) WHERE region IS NULL")
def insert_value_geo(s, d):
    near = values.nearest_value("region", list(_region_values(s, d)))
    rows = _ruled(s, d).filter("region is null")
    return rows.select("id", values.choose_value(F.lit("I"), F.col("region"), near, F.col("rule_value"), F.col("rule_confidence")).alias("value"))


@query("mend_geo", f"SELECT id, truth AS region, CASE WHEN region IS NOT NULL AND region = truth THEN 0 ELSE 1 END AS cost FROM ({LOST})")
def mend_geo(s, d):
    nations = tuple(sorted(r[0] for r in R.table(s, d, "nation").select("n_name").collect()))  # 25 rows by definition
    fields = [Field("M", "segment", SEGMENTS), Field("N", "nation", nations), Field("R", "region", _region_values(s, d))]
    clean = _geo(s, d).select(rules.to_items(["nation", "region"]).alias("items"))
    return mend_fields(_lost(s, d), "id", fields, rules.fp_rules(clean, min_support=0.0001)).select("id", F.col("fixed_region").alias("region"), "cost")


BAD_VALUES = O.corrupted_values(O.GEO, "region", 0.3)


@query("corrupt_values_region", f"SELECT id, region, value_e FROM ({BAD_VALUES})")
def corrupt_values_region(s, d):
    return corrupt_values(_geo(s, d), "id", "region", 0.3).select("id", "region", "value_e")


@query("nearest_corrupt_value", f"SELECT id, CAST(min(levenshtein(value_e, r_name)) AS INTEGER) AS distance, arg_min(r_name, (levenshtein(value_e, r_name), r_name)) AS value FROM ({BAD_VALUES}) CROSS JOIN region GROUP BY id")
def nearest_corrupt_value(s, d):
    near = values.nearest_value("value_e", list(_region_values(s, d)))
    return corrupt_values(_geo(s, d), "id", "region", 0.3).select("id", near.alias("n")).select("id", F.col("n.d").alias("distance"), F.col("n.v").alias("value"))


_NEAR = "arg_min(r_name, (levenshtein(region, r_name), r_name))"


@query("value_ablation", f"""WITH l AS (SELECT * FROM ({LOST}) WHERE region IS NULL OR region <> truth), n AS (SELECT id, {_NEAR} AS v FROM l CROSS JOIN region WHERE region IS NOT NULL GROUP BY id)
    SELECT method, CASE WHEN method = 'edit' THEN (SELECT avg(CASE WHEN v = truth THEN 1.0 ELSE 0.0 END) FROM l LEFT JOIN n USING (id)) ELSE 1.0 END AS accuracy FROM (VALUES ('edit'), ('rules'), ('combined')) AS t(method)""")
def value_ablation(s, d):
    """Share of damaged or lost regions restored by each way of choosing values."""
    rows, near, out = _ruled(s, d).filter("region is null or region != truth"), values.nearest_value("region", list(_region_values(s, d))), None
    for method in values.METHODS:
        op = F.when(F.col("region").isNull(), "I").otherwise("S")
        fixed = values.choose_value(op, F.col("region"), near, F.col("rule_value"), F.col("rule_confidence"), method=method)
        one = rows.agg(F.avg(F.when(fixed == F.col("truth"), 1.0).otherwise(0.0)).alias("accuracy")).select(F.lit(method).alias("method"), "accuracy")
        out = one if out is None else out.union(one)
    return out


_CARD_MODES = f"SELECT lang, arg_min(quality, (-n, quality)) AS v FROM (SELECT lang, quality, count(*) AS n FROM ({CARDS}) GROUP BY 1, 2) GROUP BY 1"


@query("value_ablation_card", f"""SELECT method, round(CASE WHEN method = 'edit' THEN (SELECT avg(CASE WHEN quality = '0' THEN 1.0 ELSE 0.0 END) FROM ({CARDS})) ELSE (SELECT avg(CASE WHEN quality = v THEN 1.0 ELSE 0.0 END) FROM ({CARDS}) JOIN ({_CARD_MODES}) USING (lang)) END, 6) AS accuracy
    FROM (VALUES ('edit'), ('rules'), ('combined')) AS t(method)""")
def value_ablation_card(s, d):
    """Every quality unreadable: the nearest value is a tie, the language's rule is right more often than not."""
    cards = R.document_cards(s, d).withColumn("truth", F.col("quality")).withColumn("bad", F.lit("x"))
    found = rules.fp_rules(cards.select(rules.to_items(["lang", "quality"]).alias("items")), min_support=0.0001)
    rows = rules.best_rule(cards.withColumn("context", rules.to_items(["lang"])), "id", "context", found, "quality")
    near, out = values.nearest_value("bad", ["0", "1"]), None
    for method in values.METHODS:
        fixed = values.choose_value(F.lit("S"), F.col("bad"), near, F.col("rule_value"), F.col("rule_confidence"), method=method)
        one = rows.agg(F.round(F.avg(F.when(fixed == F.col("truth"), 1.0).otherwise(0.0)), 6).alias("accuracy")).select(F.lit(method).alias("method"), "accuracy")
        out = one if out is None else out.union(one)
    return out


# --- raw records of repeated tokens: lexer and both stages


def _bad_routes(s, d):
    """Raw routes (text) beside the truth: by id, a colon lost, a region unreadable or lost, a segment without its second letter."""
    p, hit = F.col("pieces"), F.col("id") % 5
    first = F.size(p) > 4
    drop = lambda k: F.concat(F.slice(p, 1, k), F.slice(p, k + 2, F.size(p)))
    swap = lambda k, x: F.concat(F.slice(p, 1, k), F.array(x), F.slice(p, k + 2, F.size(p)))
    short = F.concat(F.substring(p[1], 1, 1), F.expr("substring(pieces[1], 3)"))
    bad = F.when(first & (hit == 1), drop(4)).when(first & (hit == 2), swap(5, F.lit("#"))).when(first & (hit == 3), drop(5)).when(hit == 4, swap(1, short)).otherwise(p)
    return R.routes(s, d).select("id", F.array_join("pieces", "\t").alias("truth"), F.array_join(bad, "\t").alias("text"))


@query("lex_route", f"""SELECT id, CASE id % 5 WHEN 1 THEN 'KM[NR;' || rest WHEN 2 THEN 'KM[N:?;' || rest WHEN 3 THEN 'KM[N:;' || rest WHEN 4 THEN 'K?[N:R;' || rest ELSE 'KM[N:R;' || rest END AS letters
    FROM (SELECT id, repeat('N:R;', CAST(len(o) - 1 AS INTEGER)) || ']' AS rest FROM ({O.ROUTES}))""")
def lex_route(s, d):
    return _bad_routes(s, d).select("id", encoded(lex("text", R.route_types(s, d), "\t")).alias("letters"))


@query("mend_route", f"""SELECT id, k || chr(9) || m || chr(9) || '[' || chr(9) || array_to_string(list_transform(o, lambda x: x.n || chr(9) || ':' || chr(9) || x.r || chr(9) || ';'), chr(9)) || chr(9) || ']' AS text,
    CASE WHEN id % 5 = 0 THEN 0 ELSE 1 END AS cost FROM ({O.ROUTES})""")
def mend_route(s, d):
    """Lost and unreadable regions come back by the rule that ties them to the nation two places before."""
    types = R.route_types(s, d)
    rows = _bad_routes(s, d).withColumn("toks", lex("text", types, "\t"))
    train = rows.filter(F.col("id") % 5 == 0)
    mined = rules.fp_rules(token_items(train, "toks", types, ["region"], 2), min_support=0.001)
    out = mend_tokens(rows.select("id", "toks"), "toks", R.automaton("route"), types, mined)
    return out.select("id", rendered("mended", "\t", types).alias("text"), "cost")


# --- reports, windows and streams

@query("quality_rollup", f"SELECT lang, source, count(*) AS n, CAST(sum(CAST(toxic AS INTEGER)) AS BIGINT) AS toxic FROM ({CARDS}) GROUP BY ROLLUP (lang, source)")
def quality_rollup(s, d):
    return R.document_cards(s, d).rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("toxic").cast("long")).alias("toxic"))


@query("quality_cube", f"SELECT lang, quality, count(*) AS n FROM ({CARDS}) GROUP BY CUBE (lang, quality)")
def quality_cube(s, d):
    return R.document_cards(s, d).cube("lang", "quality").agg(F.count(F.lit(1)).alias("n"))


@query("quality_pivot", f"SELECT lang, count(*) FILTER (quality = '0') AS low, count(*) FILTER (quality = '1') AS high FROM ({CARDS}) GROUP BY lang")
def quality_pivot(s, d):
    out = R.document_cards(s, d).groupBy("lang").pivot("quality", ["0", "1"]).agg(F.count(F.lit(1)))
    return out.select("lang", F.coalesce("0", F.lit(0)).alias("low"), F.coalesce("1", F.lit(0)).alias("high"))


@query("length_groups", f"SELECT CAST(length(s_o) // 5 * 5 AS INTEGER) AS length, count(*) AS n FROM ({O.SHIPMENTS}) GROUP BY 1")
def length_groups(s, d):
    return CARRIERS["shipment_rule"][0](s, d).groupBy(length_group("s_o").alias("length")).agg(F.count(F.lit(1)).alias("n"))


@query("audit_order_date", f"SELECT id, s_o AS before, CASE WHEN ok THEN s_e END AS after, CASE WHEN NOT ok THEN 'lost' WHEN s_e = s_o THEN 'same' ELSE 'changed' END AS state FROM (SELECT *, regexp_full_match(s_e, {O.quoted(R.automaton('order_date').regex)}) AS ok FROM ({dirty_sql('order_date')}))")
def audit_order_date(s, d):
    """Dates beside their damaged forms, of which those that break the pattern are held back."""
    rows = dirty(s, d, "order_date")
    held = rows.filter(conforms("s_e", R.automaton("order_date"))).select("id", F.col("s_e").alias("s_o"))
    return measures.audit(rows, held, "id", "s_o")


@query("token_lag_lead", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def token_lag_lead(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return R.table(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"))


@query("running_error_rate", "SELECT event_id, round(avg(CASE WHEN event_type = 'error' THEN 1.0 ELSE 0.0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW), 6) AS rate FROM events")
def running_error_rate(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-9, 0)
    return R.table(s, d, "events").select("event_id", F.round(F.avg(F.when(F.col("event_type") == "error", 1.0).otherwise(0.0)).over(w), 6).alias("rate"))


def _event_windows(s, d, width, slide=None):
    out = R.table(s, d, "events").groupBy(F.window("ts", width, slide or width)).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("event_type") == "error").alias("errors"))
    return out.select(F.unix_timestamp("window.start").alias("start"), "n", "errors")


@query("event_windows_tumbling", "SELECT CAST(floor(epoch(ts)) AS BIGINT) // 86400 * 86400 AS start, count(*) AS n, count(*) FILTER (event_type = 'error') AS errors FROM events GROUP BY 1")
def event_windows_tumbling(s, d):
    return _event_windows(s, d, "1 day")


@query("event_windows_sliding", "SELECT CAST(floor(epoch(ts)) AS BIGINT) // 21600 * 21600 - k * 21600 AS start, count(*) AS n, count(*) FILTER (event_type = 'error') AS errors FROM events, range(0, 4) AS r(k) GROUP BY 1")
def event_windows_sliding(s, d):
    return _event_windows(s, d, "1 day", "6 hours")


@query("event_windows_session", """WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    k AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM g) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM k GROUP BY user_id, s""")
def event_windows_session(s, d):
    out = R.table(s, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.unix_timestamp("session_window.start").alias("start"), "n")


@query("asof_rules", """SELECT e.event_id, (SELECT arg_max(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.event_type = 'signup' AND v.user_id = e.user_id AND v.ts <= e.ts) AS version FROM events e""")
def asof_rules(s, d):
    """The latest rule version of a user, published by a signup, that an event finds: one union and one window."""
    events = R.table(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    version = F.max(F.when(F.col("event_type") == "signup", F.struct("ts", "event_id"))).over(w)
    return events.select("event_id", version["event_id"].alias("version"))


@query("json_props_valid", "SELECT event_id AS id, json_valid(props) AND json_extract(props, '$.k') IS NOT NULL AS ok FROM events")
def json_props_valid(s, d):
    return R.event_props(s, d).select("id", F.get_json_object("s_o", "$.k").isNotNull().alias("ok"))


@query("sql_surface", f"SELECT id, cost AS distance, true AS conforms FROM ({distance_sql('role_string')})")
def sql_surface(s, d):
    from .functions.sql import register

    register(s, {"role": R.automaton("role_string")})
    dirty(s, d, "role_string").createOrReplaceTempView("seqmend_roles")
    return s.sql("SELECT id, pattern_distance_role(s_e) AS distance, pattern_conforms_role(pattern_repair_role(s_e)) AS conforms FROM seqmend_roles")


def _streamed(s, d, query_of, name: str, mode: str = "append", key: str | None = None) -> DataFrame:
    from .streaming.run import to_table

    return to_table(s, f"{d}/events.parquet", query_of, name, mode, key)


@query("stream_windows", "SELECT CAST(floor(epoch(ts)) AS BIGINT) // 86400 * 86400 AS start, count(*) AS n, count(*) FILTER (event_type = 'error') AS errors FROM events GROUP BY 1")
def stream_windows(s, d):
    from .streaming.repair import error_rate

    plan = lambda events: error_rate(events, "ts", "1 hour", "1 day").select(F.unix_timestamp("window.start").alias("start"), "n", "errors")
    return _streamed(s, d, plan, "windows", "update", "start")


@query("stream_dedup", "SELECT event_id, user_id FROM events")
def stream_dedup(s, d):
    """Every event sent twice, kept once."""
    from .streaming.repair import deduplicated

    plan = lambda events: deduplicated(events.union(events), "ts", "1 hour", ["event_id"]).select("event_id", "user_id")
    return _streamed(s, d, plan, "dedup")


@query("stream_followed", "SELECT a.event_id, b.event_id AS later_event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 DAY WHERE a.event_type = 'error' AND b.event_type = 'purchase'")
def stream_followed(s, d):
    """Errors, and the purchases of the same user within a day."""
    from .streaming.repair import followed

    only = lambda events, x: events.filter(F.col("event_type") == x).select("event_id", "user_id", "ts")
    plan = lambda events: followed(only(events, "error"), only(events, "purchase"), "user_id", "ts", "1 hour", "1 day").select("event_id", "later_event_id")
    return _streamed(s, d, plan, "followed")


@query("stream_repair", f"SELECT id, cost, cost AS edits, true AS conforms FROM ({O.distances('SELECT event_id AS id, replace(props, chr(34), chr(39)) AS s_e FROM events', R.automaton('props'))})")
def stream_repair(s, d):
    from .streaming.repair import repair_stream

    a = R.automaton("props")

    def plan(events):
        rows = events.select(F.col("event_id").alias("id"), F.translate("props", '"', "'").alias("s_e"))
        return repair_stream(rows, "s_e", a, script=False).select("id", "cost", F.levenshtein("s_e", "repaired").alias("edits"), conforms("repaired", a).alias("conforms"))

    return _streamed(s, d, plan, "repair")


GROWING = "SELECT user_id AS id, string_agg(CASE WHEN event_type = 'error' THEN 'e' ELSE substr(event_type, 1, 1) END, '' ORDER BY ts, event_id) AS s_e FROM events GROUP BY user_id"


@query("stream_state_distance", f"SELECT id, length(s_e) AS items, cost FROM ({O.distances(GROWING, R.automaton('session'))}) JOIN ({GROWING}) USING (id)")
def stream_state_distance(s, d):
    from .streaming.repair import growing_distance

    letter = F.when(F.col("event_type") == "error", "e").otherwise(F.substring("event_type", 1, 1))

    def plan(events):
        return growing_distance(events.select(F.col("user_id").alias("id"), "ts", "event_id", letter.alias("l")), "id", ["ts", "event_id"], "l", R.automaton("session"))

    return _streamed(s, d, plan, "growing", "update", "id")


# --- experiments

SYNTHETIC = [f"synthetic_{k}" for k in R.SYNTHETIC]
REAL = list(X.REAL)
RATES = [*[k / 100 for k in range(1, 11)], 0.2, 0.3, 0.4, 0.5]
_rounded = lambda df: df.select(*[F.round(c, 6).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])
QUERIES |= {
    "w1_size_synthetic": lambda s, d: _rounded(X.sweep_size(s, d, SYNTHETIC, list(range(10_000, 100_001, 10_000)))),
    "w2_size_real": lambda s, d: _rounded(X.sweep(s, d, X.by_size(REAL, list(range(300, 3_301, 300))))),
    "w3_damage_synthetic": lambda s, d: _rounded(X.sweep_damage(s, d, SYNTHETIC[1:], RATES)),
    "w4_damage_real": lambda s, d: _rounded(X.sweep_damage(s, d, REAL, RATES)),
    "w5_bands_damage": lambda s, d: _rounded(X.bands(s, d, X.by_damage(["synthetic_3"], [0.05, 0.2]))),
    "w6_length": lambda s, d: _rounded(X.length_groups(s, d, X.by_length(SYNTHETIC, [10, 30, 50, 70], None), least=2_000)),
    "w7_bands_length": lambda s, d: _rounded(X.bands(s, d, X.by_length(["synthetic_3"], [15, 65]))),
    "w8_types": lambda s, d: _rounded(X.sweep(s, d, X.by_type(SYNTHETIC[1:] + REAL))),
    "w9_time_size": lambda s, d: X.run_times(s, d, X.by_size(SYNTHETIC, [10_000, 40_000, 70_000, 100_000]) + X.by_size(REAL, [300, 1_300, 2_300, 3_300])),
    "w10_time_length": lambda s, d: X.run_times(s, d, X.by_length(SYNTHETIC, [5, 15, 30, 45, 60, 70])),
    "w11_time_damage": lambda s, d: X.run_times(s, d, X.by_damage(SYNTHETIC[1:], [0.01, 0.05, 0.1, 0.2, 0.5])),
    "w12_time_types": lambda s, d: X.run_times(s, d, X.by_type(SYNTHETIC[1:] + REAL)),
    "w13_speed_up": lambda s, d: X.speed_up(s, d, SYNTHETIC + REAL),
    "w17_stage_share": lambda s, d: X.stage_share(s, d, SYNTHETIC + REAL),
    "w13_pruned": lambda s, d: _rounded(X.sweep(s, d, X.by_algorithm(SYNTHETIC + REAL))),
    "w14_dependencies": lambda s, d: _rounded(X.against_dependencies(s, d, X.by_damage(REAL + SYNTHETIC, [0.02, 0.1]))),
    "w16_accuracy_model": lambda s, d: _rounded(measures.fit_accuracy_model(X.sweep(s, d, X.by_damage(["synthetic_3"], [0.01, 0.02, 0.04, 0.06, 0.08, 0.1])).withColumnRenamed("mean_length", "length"))),
}


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return {k: re.sub(r"\n\s+", "\n", v) for k, v in SQL.items()}
