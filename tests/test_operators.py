import pytest
from pyspark.sql import functions as F

from seqmend.functions.automaton import compile_pattern, conforms
from seqmend.operators import baselines, rules, values
from seqmend.operators.structural import apply_script, mend_structure, native_distance, pattern_distance
from seqmend.plans import measures
from seqmend.sources import records
from seqmend.sources.damage import corrupt, draw_int, sample_language


def test_mend_structure_statuses(spark):
    a = compile_pattern("a(bc)*d")
    df = spark.createDataFrame([(1, "abcd"), (2, "abd"), (3, None), (4, ""), (5, "zzzzzz")], "id int, s string")
    for options in ({}, {"dedup": True}):
        got = {r["id"]: r for r in mend_structure(df, "s", a, **options).collect()}
        assert [got[k]["status"] for k in range(1, 6)] == ["conform", "repaired", "null_input", "repaired", "repaired"]
        assert got[3]["repaired"] is None and got[4]["repaired"] == "ad" and got[1]["cost"] == 0
    got = {r["id"]: r for r in mend_structure(df, "s", a, max_cost=2).collect()}
    assert got[5]["status"] == "unrepairable" and got[5]["script"] is None
    with pytest.raises(ValueError):
        mend_structure(df, "s", a, algorithm="other")
    assert mend_structure(df.filter("id > 9"), "s", a).count() == 0


@pytest.mark.parametrize("name,alphabet", [("url", "abcxyz/."), ("catalogue", "K:NYT/E")])
def test_replay_and_kernels_agree(spark, data, name, alphabet):
    make = records.urls if name == "url" else records.catalogue_lines
    a = records.automaton(name)
    rows = corrupt(make(spark, data), "id", "s_o", 0.1, alphabet=alphabet)
    out = mend_structure(rows, "s_e", a).withColumn("d", pattern_distance("s_e", a))
    out = out.withColumn("native", native_distance("s_e", a) if a.states <= 24 else F.col("d"))
    bad = out.filter((apply_script("s_e", "script") != F.col("repaired")) | ~conforms("repaired", a) | (F.levenshtein("s_e", "repaired") != F.col("cost")) | (F.col("d") != F.col("cost")) | (F.col("native") != F.col("d")))
    assert out.count() > 40 and bad.count() == 0


def test_damage_is_reproducible_and_of_its_type(spark):
    df = spark.range(200).select("id", F.lit("abcdefghij").alias("s"))
    for types, change in (("L", -1), ("R", 1), ("D", 0)):
        one = corrupt(df, "id", "s", 0.3, types)
        rows = one.collect()
        assert rows == corrupt(df.repartition(3), "id", "s", 0.3, types).orderBy("id").collect()
        assert all((len(r["s_e"]) - 10) * change >= 0 for r in rows) and any(r["s_e"] != r["s"] for r in rows)
        if types == "D":
            assert all(len(r["s_e"]) == 10 for r in rows)
    assert corrupt(df, "id", "s", 0.0).filter("s_e != s").count() == 0
    assert draw_int(5, 3, 1) == ((5 * 48271 + 3 * 16807 + 1) % 2147483647 * 48271 + 12345) % 2147483647


def test_samples_obey_their_pattern(spark):
    for k in records.SYNTHETIC:
        a = records.automaton(f"synthetic_{k}")
        words = sample_language(spark.range(100), "id", a).withColumn("ok", conforms("s_o", a))
        assert words.filter("not ok").count() == 0
        assert 30 < words.agg(F.avg(F.length("s_o"))).first()[0] < 60


def test_fourth_example(spark):
    near = values.nearest_value(F.lit("itcmp"), ["ip", "tcp", "icmp", "udp"])
    pick = lambda conf: values.choose_value(F.lit("S"), F.lit("itcmp"), near, F.lit("tcp"), F.lit(conf).cast("double"))
    row = spark.range(1).select(near.alias("n"), pick(0.9).alias("a"), pick(0.8).alias("b"), pick(None).alias("c"), values.gamma_all(F.lit("itcmp"), ["ip", "tcp", "icmp", "udp"]).alias("g")).first()
    assert (row["a"], row["b"], row["c"]) == ("tcp", "icmp", "icmp") and row["n"]["v"] == "icmp"
    assert {k: round(v, 6) for k, v in row["g"].items()} == {"ip": 0.4, "tcp": 0.6, "icmp": 0.8, "udp": 0.2}
    row = spark.range(1).select(values.nearest_value(F.lit("txp"), ["ip", "tcp", "icmp", "udp"]).alias("a"), values.nearest_value(F.lit("xxx"), ["ip", "tcp", "icmp", "udp"]).alias("b")).first()
    assert tuple(row["a"]) == (1, "tcp") and tuple(row["b"]) == (3, "ip")


def test_rules(spark):
    df = spark.createDataFrame([(k, "80" if k % 10 else "22", "tcp" if k % 10 else "ssh") for k in range(100)], "id int, port string, protocol string").withColumn("items", rules.to_items(["port", "protocol"]))
    own = {(tuple(r["antecedent"]), r["consequent"]): (r["support"], r["confidence"]) for r in rules.rules_of(rules.apriori(df)).collect()}
    grown = {(tuple(r["antecedent"]), r["consequent"]): (r["support"], r["confidence"]) for r in rules.fp_rules(df).collect()}
    assert own == grown and own[(("port=80",), "protocol=tcp")] == (0.9, 1.0)
    asked = spark.createDataFrame([(1, ["port=80"]), (2, ["port=443"]), (3, None)], "id int, c array<string>")
    got = {r["id"]: r["rule_value"] for r in rules.best_rule(asked, "id", "c", rules.fp_rules(df), "protocol").collect()}
    assert got == {1: "tcp", 2: None, 3: None}


def test_dependencies(spark):
    a = compile_pattern("xA(yB)*")
    assert baselines.dependencies(a) == {"x": "A", "y": "B"}
    row = spark.range(1).select(*[baselines.dependency_only(F.lit(t), a, m) for t in ("xByB", "xyyB", "") for m in ("cascade", "window")]).first()
    assert tuple(row) == ("xAyB", "xAyB", "xAyB", "xABB", "", "")
    df = spark.createDataFrame([(1, "bba"), (2, "")], "id int, s string")
    assert {r["id"]: r["cost"] for r in baselines.brute_force(df, "id", "s", compile_pattern("b(ab)*"), 7).collect()} == {1: 2, 2: 1}


def test_measures(spark):
    rows = [("abcd", "abd", "abcd", 1), ("abcd", "abxd", "abd", 1), ("abcd", "abcd", "abcd", 0), ("ab", "axb", "xxxx", 2)]
    df = spark.createDataFrame(rows, "s_o string, s_e string, s_r string, cost int")
    got = measures.accuracy(df).first()
    assert got["damaged"] == 3 and abs(got["accuracy"] - 1 / 3) < 1e-9 and abs(got["mean_improve_rate"] - (1 + 0 - 3) / 3) < 1e-9
    assert {r["band"] for r in measures.improve_histogram(df).collect()} == {-1, 0, 4}
    assert tuple(measures.precision_recall(df).first()) == (1.0, 1.0)
    model = spark.createDataFrame([(m, 45.0, 0.9 ** (m * 45)) for m in (0.01, 0.05, 0.1)], "mu double, length double, accuracy double")
    assert abs(measures.fit_accuracy_model(model).first()["p_a"] - 0.9) < 1e-9


def test_shipment_strings_are_those_of_the_rules(spark, data):
    from seqmend.sources import records

    want, got = records.shipment_rules(spark, data).select("id", "s_o"), records.shipment_strings(spark, data)
    assert got.count() == want.count() > 0 and got.exceptAll(want).isEmpty()


def test_fields_by_packed_and_by_joined_rules(spark, monkeypatch):
    """A set of rules too large for the plan is joined instead: the same values."""
    from seqmend.plans import mend

    fields = [mend.Field("N", "nation", ("CHINA", "FRANCE", "PERU")), mend.Field("R", "region", ("AMERICA", "ASIA", "EUROPE"))]
    whole = [(k, n, r) for k, (n, r) in enumerate([("CHINA", "ASIA"), ("FRANCE", "EUROPE"), ("PERU", "AMERICA")] * 4)]
    df = spark.createDataFrame([*whole, (90, "PERU", None), (91, "CHINA", "XX"), (92, None, "EUROPE"), (93, None, None), (94, "FRANC", "EUROPE")], "id long, nation string, region string")
    by_plan = sorted(mend.mend_fields(df, "id", fields).select("id", "fixed_nation", "fixed_region", "cost").collect())
    assert [tuple(r) for r in by_plan if r["id"] in (90, 91, 92)] == [(90, "PERU", "AMERICA", 1), (91, "CHINA", "ASIA", 1), (92, "FRANCE", "EUROPE", 1)]
    assert [tuple(r) for r in by_plan if r["id"] == 94] == [(94, "FRANCE", "EUROPE", 1)]
    monkeypatch.setattr(mend, "MOST_RULES", 0)
    assert sorted(mend.mend_fields(df, "id", fields).select("id", "fixed_nation", "fixed_region", "cost").collect(), key=lambda r: r["id"]) == by_plan


def test_audit(spark):
    before = spark.createDataFrame([(1, "a", 0), (2, "b", 0), (3, None, 0), (4, "d", 0), (5, None, 0)], "id int, s string, after int")
    after = spark.createDataFrame([(1, "a"), (2, "x"), (3, None), (5, "e"), (6, None)], "id int, s string")
    got = {r["id"]: r["state"] for r in measures.audit(before, after, "id", "s").collect()}
    assert got == {1: "same", 2: "changed", 3: "same", 4: "lost", 5: "changed", 6: "new"}


def test_quantile_bounds_give_even_bins(spark):
    df = spark.range(1_000).select((F.col("id") * 37 % 1_000).cast("double").alias("x"))
    bounds = values.quantiles(df, "x", 4)
    sizes = {r["b"]: r["count"] for r in df.groupBy(values.discretize("x", bounds).alias("b")).count().collect()}
    assert set(sizes) == {"b0", "b1", "b2", "b3"} and all(abs(n - 250) <= 5 for n in sizes.values())
    assert spark.range(1).select(values.discretize(F.lit(None).cast("double"), bounds).alias("b")).first()["b"] is None


def test_value_targets_are_the_inserted_and_replaced_items(spark):
    a = compile_pattern("a(bc)*d")
    df = spark.createDataFrame([(1, "abcd"), (2, "abd"), (3, "axcd"), (4, "abcdd"), (5, None)], "id int, s string")
    rows = values.value_targets(mend_structure(df, "s", a), "id").collect()
    assert sorted((r["id"], r["op"]) for r in rows if r["id"] != 2) == [(3, "S")] and {r["id"] for r in rows} <= {2, 3}
    assert [r["old"] for r in rows if r["id"] == 3] == ["x"]


def test_words_and_damage_of_a_batch(spark):
    """Words damaged in the pass that makes them are those that corrupt damages, and each is of its pattern."""
    from seqmend.sources import records
    from seqmend.sources.damage import M, corrupt, sample_language

    ids = spark.createDataFrame([(k,) for k in [0, 1, M - 1, M, M + 5, -7, 1 << 40, *range(50, 250)]], "id long")
    for name, mu, types, alphabet in (("synthetic_1", 0.05, "LRD", "abcxyz"), ("synthetic_3", 0.5, "R", "q"), ("catalogue", 1.0, "LRD", "K:NYTß"), ("synthetic_4", 1.0, "L", "ab")):
        a = records.automaton(name)
        made = sample_language(ids, "id", a, 30, damage=(mu, types, alphabet, 1))
        want = corrupt(made.select("id", "s_o"), "id", "s_o", mu, types, alphabet, 1)
        got = {r["id"]: (r["s_o"], r["s_e"]) for r in made.collect()}
        assert got == {r["id"]: (r["s_o"], r["s_e"]) for r in want.collect()} and len(got) == 207
        assert got == {r["id"]: (r["s_o"], r["s_e"]) for r in sample_language(ids.repartition(5), "id", a, 30, damage=(mu, types, alphabet, 1)).collect()}
        assert all(a.matches(x) for x, _ in got.values())


def test_repaired_strings_without_scripts(spark):
    from seqmend.functions.automaton import compile_pattern
    from seqmend.operators.structural import mend_structure

    df = spark.createDataFrame([(0, "ab"), (1, ""), (2, None), (3, "aßb\U0001f600"), (4, "zzzz"), (5, "b")], "id int, s string")
    for pattern in ("(ab)*", "a(b|c)*ß?d", "a.b"):
        a = compile_pattern(pattern)
        for cost in (None, 1):
            plain, full = [mend_structure(df, "s", a, max_cost=cost, script=x).select("id", "repaired", "cost", "status") for x in (False, True)]
            assert sorted(plain.collect(), key=str) == sorted(full.collect(), key=str)
