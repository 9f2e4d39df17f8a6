"""SQL functions for patterns."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators.kernels import BatchRepair
from ..operators.structural import MATRIX, matrix_rows
from .automaton import INFINITE, Automaton


def register(spark: SparkSession, patterns: dict[str, Automaton]) -> None:
    """For each name: pattern_distance_<name>(s), pattern_repair_<name>(s), pattern_conforms_<name>(s) and the table function pattern_matrix_<name>(s)."""
    for name, automaton in patterns.items():
        spark.udf.register(f"pattern_distance_{name}", _distance(automaton))
        spark.udf.register(f"pattern_repair_{name}", _repair(automaton))
        spark.udtf.register(f"pattern_matrix_{name}", _matrix(automaton))
        regex = f"^(?:{automaton.regex})\\z".replace("\\", "\\\\").replace("'", "\\'")
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION pattern_conforms_{name}(s STRING) RETURNS BOOLEAN RETURN s RLIKE '{regex}'")


def _matrix(automaton: Automaton):
    @F.udtf(returnType=MATRIX)
    class Matrix:
        def eval(self, text: str):
            if text is not None:
                yield from matrix_rows(text, automaton)

    return Matrix


def _distance(automaton: Automaton):
    @F.pandas_udf("int")
    def distance(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        repair = BatchRepair(automaton)
        for texts in batches:
            given = texts.notna().to_numpy()
            cost = np.full(len(texts), INFINITE)
            cost[given] = repair.distances(texts[given].tolist())
            yield pd.Series(cost).where(cost < INFINITE).astype("Int32")

    return distance


def _repair(automaton: Automaton):
    @F.pandas_udf("string")
    def repaired(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        repair = BatchRepair(automaton)
        for texts in batches:
            given = texts.dropna()
            own = given.tolist()
            _, scripts = repair.repairs(own)
            yield pd.Series([None if s is None else repair.apply(t, s) for t, s in zip(own, scripts)], index=given.index, dtype=object).reindex(texts.index)

    return repaired
