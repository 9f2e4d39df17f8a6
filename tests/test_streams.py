from datetime import datetime, timedelta

from pyspark.sql import functions as F

from seqmend.functions.automaton import compile_pattern
from seqmend.functions.sql import register
from seqmend.operators.structural import mend_structure
from seqmend.sources.records import write_by_status
from seqmend.streaming.repair import error_rate, repair_stream
from seqmend.streaming.run import to_files, to_table

DAY = datetime(2024, 1, 1)


def test_late_rows_are_dropped_once_their_window_is_closed(spark, tmp_path):
    """The watermark of a batch holds for late rows from the second batch after it."""
    for at in [DAY, DAY + timedelta(days=10), DAY + timedelta(days=10, hours=1), DAY]:
        spark.createDataFrame([(at, "error"), (at, "view")], "ts timestamp, event_type string").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    plan = lambda e: error_rate(e, "ts", "1 hour", "1 day").select(F.col("window.start").cast("date").cast("string").alias("start"), "n", "errors")
    got = {r["start"]: (r["n"], r["errors"]) for r in to_table(spark, str(tmp_path / "in"), plan, "late", "update", "start", files=1).collect()}
    assert got == {"2024-01-01": (2, 1), "2024-01-11": (4, 2)}


def test_repairs_of_a_stream_by_status(spark, tmp_path):
    a = compile_pattern("a(bc)*d")
    rows = [(1, "abcd"), (2, "abcbd"), (3, None), (4, "zzzzzz")]
    df = spark.createDataFrame(rows, "id int, s string")
    df.write.parquet(str(tmp_path / "in"))
    stream = repair_stream(spark.readStream.schema(df.schema).parquet(str(tmp_path / "in")), "s", a, max_cost=2)
    to_files(stream, str(tmp_path / "out"), str(tmp_path / "state"), None).awaitTermination()
    got = {r["id"]: (r["status"], r["repaired"], r["cost"]) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got == {1: ("conform", "abcd", 0), 2: ("repaired", "abcd", 1), 3: ("null_input", None, None), 4: ("unrepairable", None, None)}
    write_by_status(mend_structure(df, "s", a, max_cost=2), str(tmp_path / "batch"))
    assert spark.read.parquet(str(tmp_path / "batch")).filter("status = 'unrepairable'").count() == 1


def test_sql_functions_of_patterns_with_quotes_and_backslashes(spark):
    register(spark, {"quoted": compile_pattern("a'\\\\*b")})
    got = spark.sql("SELECT pattern_conforms_quoted(s) AS ok, pattern_distance_quoted(s) AS d FROM VALUES (\"a'b\"), (\"ab\") AS t(s)").collect()
    assert [(r["ok"], r["d"]) for r in got] == [(True, 0), (False, 1)]
