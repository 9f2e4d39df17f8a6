import pytest
from pyspark.sql import functions as F

from seqmend.functions.automaton import compile_pattern
from seqmend.functions.lexer import TokenType, lex, rendered
from seqmend.plans.mend import mend_tokens

TYPES = [
    TokenType("A", "action", ("alert", "log", "pass")), TokenType("P", "proto", ("ip", "tcp", "icmp", "udp")), TokenType("D", "direction", ("->",)),
    TokenType("S", "from", ("21", "80", "any"), before="->"), TokenType("T", "to", ("21", "80", "any"), after="->"),
]
RULE = compile_pattern("A P S D T", "token")


@pytest.fixture(scope="module")
def rules_log(spark):
    """tcp in nine of ten conforming rules to port 21."""
    raw = [(k, f"alert {'tcp' if k % 10 else 'udp'} any -> 21") for k in range(50)]
    raw += [(100, "alert itcmp any -> 21"), (101, "alert any -> 21"), (102, "log txp 80 -> any"), (103, None), (104, ""), (105, "alert tcp any 21 -> 21")]
    return spark.createDataFrame(raw, "id int, raw string").withColumn("toks", lex("raw", TYPES))


def mended(rows, **options):
    out = mend_tokens(rows, "toks", RULE, TYPES, **options).filter("id >= 100").select("id", rendered("mended", types=TYPES).alias("m"), "cost")
    return {r["id"]: (r["m"], r["cost"]) for r in out.collect()}


def test_lexer_marks_what_it_does_not_know(rules_log):
    got = {r["id"]: r["e"] for r in rules_log.select("id", F.array_join(F.transform("toks", lambda t: t["sym"]), "").alias("e")).collect()}
    assert got[0] == "APSDT" and got[100] == "A?SDT" and got[101] == "ASDT" and got[104] == "" and got[103] is None and got[105] == "APSSDT"


def test_a_surer_rule_beats_the_nearest_value(rules_log):
    got = mended(rules_log)
    assert got[100] == ("alert tcp any -> 21", 1) and got[101] == ("alert tcp any -> 21", 1) and got[102] == ("log tcp 80 -> any", 1)
    assert got[103] == (None, None) and got[104] == ("<action> <proto> <from> -> <to>", 5) and got[105][1] == 1


def test_methods_and_fallbacks(rules_log):
    edit = mended(rules_log, method="edit")
    assert edit[100][0] == "alert icmp any -> 21" and edit[101][0] == "alert <proto> any -> 21"
    assert mended(rules_log, method="edit", fallback="mode")[101][0] == "alert tcp any -> 21"
    with pytest.raises(Exception, match="no value for"):
        mended(rules_log, method="edit", fallback="error")
    with pytest.raises(ValueError):
        mend_tokens(rules_log, "toks", RULE, TYPES, fallback="guess")


def test_rules_are_found_by_their_first_item_and_the_context_is_worked_out_once(spark):
    from pyspark.sql import Row

    from seqmend.plans.mend import first_held, packed

    rule = lambda a, v, c: Row(antecedent=a, consequent=f"t={v}", token="t", support=0.1, confidence=c)
    held = packed([rule(["a=1", "b=2"], "both", 0.9), rule(["b=2"], "b", 0.8), rule(["a=1"], "a", 0.7), rule([], "any", 0.5)], "t")
    df = spark.createDataFrame([(0, ["b=2", "a=1"]), (1, ["b=2"]), (2, ["a=1", "z=0"]), (3, []), (4, ["z=0"])], "id int, items array<string>")
    out = df.select("id", first_held(held, F.array_distinct("items"))["v"].alias("v"))
    assert {r["id"]: r["v"] for r in out.collect()} == {0: "both", 1: "b", 2: "a", 3: "any", 4: "any"}
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "array_except(" in plan and all("items" not in part[:80] for part in plan.split("array_except(")[1:])
    assert packed([], "t") is None and df.select(first_held(None, F.col("items"))["v"].alias("v")).distinct().collect() == [(None,)]
