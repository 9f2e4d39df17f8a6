import duckdb
import pytest

import __spark_entry__ as entry_file
from seqmend import catalogue
from seqmend.plans import experiments as X

NAMES = ["distance_customer_name", "repair_role_string", "distance_session_native", "corrupt_url", "corrupt_values_region", "nearest_corrupt_value", "conforms_url", "script_replay", "pruned_cells", "dependency_accuracy", "nearest_region", "nearest_part_name_join", "fp_rules_geo", "mend_geo", "lex_route", "mend_route", "value_ablation", "value_ablation_card", "explain_example", "event_windows_session", "asof_rules", "sql_surface", "stream_repair", "stream_state_distance", "stream_windows", "stream_dedup", "stream_followed", "audit_order_date", "discretize_quantity", "sql_matrix", "dependency_list", "gamma_values"]


@pytest.fixture(scope="module")
def sql(data):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents labels pages conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    return con


def rows(frame):
    return sorted([tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in frame], key=str)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, data, sql, name):
    got = catalogue.queries()[name](spark, data)
    columns = sorted(got.columns)
    want = sql.sql(f"SELECT {', '.join(columns)} FROM ({catalogue.oracle_sql()[name]})").fetchall()
    assert rows(got.select(*columns).collect()) == rows(want)


def test_entry(spark):
    out = entry_file.entry(spark)
    assert out.count() == 50 and set(entry_file.oracle_sql()) <= set(entry_file.queries())


def test_trends(spark, data):
    types = {r["types"]: r["accuracy"] for r in X.sweep(spark, data, X.by_type(["synthetic_2"], 600)).collect()}
    assert types["L"] < types["R"] and types["L"] < types["D"] and types["D"] > 0.7
    mus = {r["mu"]: r["accuracy"] for r in X.sweep(spark, data, X.by_damage(["synthetic_3"], [0.02, 0.2], 600)).collect()}
    assert mus[0.2] < mus[0.02]
    methods = {r["method"]: r for r in X.against_dependencies(spark, data, X.by_damage(["shipment_rule"], [0.05], 600)).collect()}
    assert methods["automaton"]["accuracy"] > methods["window"]["accuracy"] and methods["cascade"]["mean_improve_rate"] < 0


def test_size_and_length_experiments(spark, data):
    """w1 takes the paper's sizes as far as the keys go, and gives what a sweep gives; w6 takes all patterns and keys."""
    assert X.sizes_held(spark, data, [10_000, 20_000]) == [1_500] and X.sizes_held(spark, data, [500, 1_000]) == [500, 1_000]
    names = ["synthetic_2", "synthetic_3"]
    assert rows(X.sweep_size(spark, data, names, [100, 300]).collect()) == rows(X.sweep(spark, data, X.by_size(names, [100, 300])).collect())
    got = catalogue.queries()["w1_size_synthetic"](spark, data).collect()
    assert sorted((r["carrier"], r["m"]) for r in got) == [(f"synthetic_{k}", 1_500) for k in (1, 2, 3, 4)]
    groups = X.length_groups(spark, data, X.by_length(names, [10, 70], None)).collect()
    assert {r["carrier"] for r in groups} == set(names) and sum(r["strings"] for r in groups) == 2 * 2 * 1_500
    assert min(r["length"] for r in groups) <= 5 and max(r["length"] for r in groups) >= 90


def test_damage_experiments_make_the_strings_once(spark, data):
    want = X.sweep(spark, data, X.by_damage(["synthetic_2", "catalogue"], [0.05, 0.3], 400))
    assert rows(X.sweep_damage(spark, data, ["synthetic_2", "catalogue"], [0.05, 0.3], 400).collect()) == rows(want.collect())


def test_time_experiments(spark, data):
    assert [r["mu"] for r in X.run_times(spark, data, X.by_damage(["synthetic_2"], [0.01, 0.1], 200)).collect()] == [0.01, 0.1]
    one = X.speed_up(spark, data, ["synthetic_3"], 300, 1).first()
    assert one["cells_skipped"] > 0 and one["accuracy_lost"] == 0
    share = X.stage_share(spark, data, ["synthetic_2"], 300).first()
    assert abs(share["program"] + share["restoration"] + share["scripts"] - 1) < 1e-6


def test_nearest_value_join_has_no_limit(spark):
    """A text far from every value gets the nearest all the same, as with the small sets."""
    from seqmend.operators.values import nearest_value, nearest_value_join

    names = ["almond", "apricot", "blanched", "cornflower", "turquoise"]
    df = spark.createDataFrame([(1, "almnd"), (2, "aprXXXXt"), (3, "zzzzzzzzzzzzz"), (4, ""), (5, None), (6, "aprXXXXt"), (7, "cornfl")], "id int, t string")
    got = nearest_value_join(df, "id", "t", spark.createDataFrame([(v,) for v in names], "v string"), "v").select("id", "value", "distance")
    assert rows(got.collect()) == rows(df.select("id", nearest_value("t", names).alias("b")).select("id", "b.v", "b.d").collect())


@pytest.mark.parametrize("name", ["dependency_list", "explain_example", "gamma_values", "sql_matrix"])
def test_query_reads_a_given_table(spark, data, name):
    """Spark itself reads the table: none of these made its data up."""
    files = catalogue.queries()[name](spark, data).inputFiles()
    assert any(f.endswith(("lineitem.parquet", "customer.parquet")) for f in files)
