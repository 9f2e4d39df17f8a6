"""Structural repair of a column: the closest conforming string, its cost and the edit script.

Conforming strings are recognised in the JVM, where their scripts are made too; only the
others, and no other column, go through the kernel in Arrow batches. With ``dedup`` each
different dirty string is repaired once.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.automaton import INFINITE, Automaton, conforms
from ..functions.texts import code_points, strings
from .kernels import DELETE, INSERT, KEEP, OPS, BatchRepair, Scripts, edge_costs, plan

SCRIPT = "array<struct<op:string,pos:int,sym:string,old:string,new:string>>"
#: Largest automaton that kernel="auto" leaves to the expression kernel: beyond it, its interpretation costs more than Arrow.
NATIVE_STATES = 8
ALGORITHMS = ("exact", "pruned")


def _check(algorithm: str, automaton: Automaton) -> bool:
    if algorithm not in ALGORITHMS:
        raise ValueError(f"algorithm is one of {ALGORITHMS}, not {algorithm!r}")
    plan(automaton, max((d for d in automaton.depth if d < INFINITE), default=0))  # once here, not in every task
    return algorithm == "pruned"


def pattern_distance(col: Column | str, automaton: Automaton, algorithm: str = "exact", kernel: str = "arrow", max_cost: int | None = None) -> Column:
    """Edits from a string to the closest word; null for null, and where no word is within max_cost."""
    pruned = _check(algorithm, automaton)
    if kernel not in ("arrow", "native", "auto"):
        raise ValueError(f"kernel is arrow, native or auto, not {kernel!r}")
    plain = not pruned and max_cost is None
    if plain and (kernel == "native" or kernel == "auto" and automaton.states <= NATIVE_STATES):
        return native_distance(col, automaton)

    @F.arrow_udf("int")
    def distance(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        repair = BatchRepair(automaton)
        for texts in batches:
            given = np.flatnonzero(texts.is_valid().to_numpy(zero_copy_only=False))
            cost = np.full(len(texts), INFINITE, np.int32)
            cost[given] = repair.distances(texts.take(pa.array(given)).to_pylist(), pruned, max_cost)
            yield pa.array(cost, mask=cost >= INFINITE)

    col = F.col(col) if isinstance(col, str) else col
    fine = conforms(col, automaton)
    return F.when(fine, F.lit(0)).otherwise(distance(F.when(~fine, col)))


def native_distance(col: Column | str, automaton: Automaton) -> Column:
    """The same distance as one expression, without Python: for automata of up to about NATIVE_STATES states."""
    a, q = automaton, automaton.states
    col = F.col(col) if isinstance(col, str) else col

    def closed(base: Column) -> Column:
        return F.array(base[0], *[F.least(*[base[p] + F.lit(a.gap[p][s]) for p in range(q) if a.gap[p][s] < INFINITE]) for s in range(1, q)]) if q > 1 else F.array(base[0])

    def step(row: Column, letter: Column) -> Column:
        out = [row[0] + 1]
        for s in range(1, q):
            own = a.symbols[s].accepts
            miss = F.lit(0) if own is None else F.when(letter.isin(sorted(own)), 0).otherwise(1)
            before = F.least(*[row[p] for p in a.preds[s]]) if len(a.preds[s]) > 1 else row[a.preds[s][0]]
            out.append(F.least(before + miss, row[s] + 1))
        return F.transform(F.array(F.array(*out)), closed)[0]

    def best(row: Column) -> Column:
        ends = [row[s] for s in a.finals]
        return F.least(*ends) if len(ends) > 1 else ends[0]

    if not a.finals:
        return F.lit(None).cast("int")
    letters = F.filter(F.split(col, ""), lambda c: c != "")
    return F.when(col.isNotNull(), F.aggregate(letters, F.array(*map(F.lit, a.depth)), step, best))


def prunable(col: Column | str, automaton: Automaton) -> Column:
    """Whether the pruned algorithm's guard lets a string through; others are repaired exactly."""
    return F.length(col) >= automaton.max_tail_depth


def letters_of(texts: list) -> tuple[np.ndarray, list[str]]:
    """The letters of texts end to end as codes, and the letters that codes name."""
    points, codes = np.unique(code_points(texts), return_inverse=True)
    return codes.reshape(-1).astype(np.int64), [chr(p) for p in points]


def script_arrays(texts: list, scripts: Scripts, repair: BatchRepair) -> tuple[pa.Array, pa.Array]:
    """Repaired strings, and scripts as lists of structs, built from whole columns of steps."""
    codes, names = letters_of(texts)
    sizes = np.array([len(t) for t in texts], np.int64)
    starts, owner = np.cumsum(sizes) - sizes, scripts.owner
    known = pa.array(names + repair.emit, pa.string())
    inserted, kept, dropped = (scripts.op == x for x in (INSERT, KEEP, DELETE))
    old = np.where(inserted, 0, codes[np.minimum((starts[owner] + scripts.at - 1), max(0, len(codes) - 1))] if len(codes) else 0)
    new = np.where(kept, old, len(names) + scripts.to)
    named = lambda x, none: known.take(pa.array(x, mask=none))
    after = named(new, dropped)
    steps = pa.StructArray.from_arrays([pa.array(list(OPS), pa.string()).take(pa.array(scripts.op)), pa.array(scripts.at, pa.int32()), after, named(old, inserted), after], names=["op", "pos", "sym", "old", "new"])
    ends = np.concatenate([[0], np.cumsum(scripts.lengths)])
    stays = np.concatenate([[0], np.cumsum(~dropped)])[ends]
    none = pa.array(np.append(scripts.missing, False))
    lists = pa.ListArray.from_arrays(pc.if_else(none, None, pa.array(ends, pa.int32())), steps)
    words = pa.ListArray.from_arrays(pc.if_else(none, None, pa.array(stays, pa.int32())), after.filter(pa.array(~dropped)))
    return pc.binary_join(words, ""), lists


def repaired_strings(texts: list, scripts: Scripts, repair: BatchRepair) -> pa.Array:
    """Repaired strings alone, without lists of steps."""
    if any(len(e) != 1 for e in repair.emit[1:]):
        return script_arrays(texts, scripts, repair)[0]
    emitted = np.array([0, *map(ord, repair.emit[1:])], np.uint32)
    points, stays, kept = code_points(texts), scripts.op != DELETE, scripts.op == KEEP
    sizes = np.array([len(t) for t in texts], np.int64)
    out = emitted[scripts.to]
    out[kept] = points[(np.repeat(np.cumsum(sizes) - sizes, scripts.lengths) + scripts.at)[kept] - 1]
    before = np.concatenate([[0], np.cumsum(stays)])
    ends = np.cumsum(scripts.lengths)
    words = strings(out[stays], before[ends] - before[ends - scripts.lengths])
    return pc.if_else(pa.array(scripts.missing), None, words) if scripts.missing.any() else words


def kept_script(col: Column) -> Column:
    """The script of a string that stays as it is."""
    step = lambda c, i: F.struct(F.lit("N").alias("op"), (i + 1).alias("pos"), c.alias("sym"), c.alias("old"), c.alias("new"))
    return F.transform(F.filter(F.split(col, ""), lambda c: c != ""), step)


def mend_structure(df: DataFrame, col: str, automaton: Automaton, algorithm: str = "exact", max_cost: int | None = None, script: bool = True, dedup: bool = False, partitions: int | None = None) -> DataFrame:
    """df with repaired, cost, status and, if wanted, script.

    status: conform, repaired, unrepairable (no word, or none within max_cost), null_input.
    ``partitions`` deals the strings anew by their hash before the kernel: a few megabytes of
    strings are much work, and adaptive execution would join them into one task.
    """
    pruned = _check(algorithm, automaton)
    if dedup:
        each = mend_structure(df.select(col).filter(F.col(col).isNotNull()).distinct(), col, automaton, algorithm, max_cost, script, partitions=partitions)
        joined = df.join(each, col, "left")
        return joined.withColumn("status", F.coalesce("status", F.lit("null_input"))).select(*df.columns, *[c for c in each.columns if c != col])
    if partitions:
        df = df.repartition(partitions, F.xxhash64(col, *[c for c in df.columns if c != col and dict(df.dtypes)[c] in ("bigint", "int")]))
    found = "repaired string, cost int" + (f", script {SCRIPT}" if script else "")
    names = [x.split()[0] for x in ("repaired", "cost", "script")[: 2 + script]]

    @F.arrow_udf(f"struct<{', '.join(f.replace(' ', ':', 1) for f in found.split(', ', 2))}>")
    def mend(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        repair = BatchRepair(automaton)
        for texts in batches:
            dirty = np.flatnonzero(texts.is_valid().to_numpy(zero_copy_only=False))
            some = texts.take(pa.array(dirty)).to_pylist()
            cost, scripts = repair.scripts(some, pruned, max_cost)
            repaired, *steps = script_arrays(some, scripts, repair) if script else (repaired_strings(some, scripts, repair),)
            own = pa.StructArray.from_arrays([repaired, pa.array(cost, pa.int32(), mask=scripts.missing), *steps], names=names)
            place = np.zeros(len(texts), np.int64)
            place[dirty] = np.arange(len(dirty))
            yield own.take(pa.array(place, mask=~texts.is_valid().to_numpy(zero_copy_only=False)))

    text, fine = F.col(col), conforms(col, automaton)
    once = df.withColumn("_mended", mend.asNondeterministic()(F.when(~fine, text)))
    fine = text.isNotNull() & F.col("_mended").isNull()  # the same, without matching once more
    status = F.when(text.isNull(), "null_input").when(fine, "conform").when(F.col("_mended.cost").isNull(), "unrepairable").otherwise("repaired")
    out = {"repaired": F.when(fine, text).otherwise(F.col("_mended.repaired")), "cost": F.when(fine, F.lit(0)).otherwise(F.col("_mended.cost")), "status": status}
    if script:
        out["script"] = F.when(fine, kept_script(text)).otherwise(F.col("_mended.script"))
    return once.withColumns(out).drop("_mended")


def apply_script(text: Column | str, script: Column | str) -> Column:
    """The string that a script makes of its input, in the JVM."""
    script = F.col(script) if isinstance(script, str) else script
    return F.array_join(F.transform(F.filter(script, lambda e: e["op"] != "D"), lambda e: e["new"]), "")


def pruned_cells(length: int, automaton: Automaton) -> int:
    """Cells that the pruned algorithm skips in the rows 1..length."""
    return sum(d > i + 1 for i in range(1, length + 1) for d in automaton.edge_depth) if length >= automaton.max_tail_depth else 0


def cell_report(df: DataFrame, col: str, automaton: Automaton) -> DataFrame:
    """Cells of all strings, and those the pruned algorithm skips: counted in the JVM from the edges' depths."""
    deepest = max(automaton.edge_depth, default=0)
    skipped = [sum(d > i + 1 for d in automaton.edge_depth) for i in range(1, max(1, deepest - 1))]
    upto = [sum(skipped[:k]) for k in range(len(skipped) + 1)]
    n = F.length(col)
    own = F.when(prunable(col, automaton), F.element_at(F.array(*map(F.lit, upto)), F.least(n, F.lit(len(skipped))) + 1)).otherwise(0)
    return df.agg(F.sum(n.cast("long") * len(automaton.edges)).alias("cells"), F.sum(own.cast("long")).alias("skipped"), F.count(col).alias("strings"))


MATRIX = "i int, edge int, cost int"


def matrix_rows(text, automaton: Automaton, pruned: bool = False) -> list[tuple[int, int, int | None]]:
    """(i, edge, cost) of one string; edge -1 is the virtual start, a pruned cell has no cost."""
    return [(i, k - 1, None if c >= INFINITE else c) for i, row in enumerate(edge_costs(text, automaton, pruned)) for k, c in enumerate(row)]


def explain_matrix(spark: SparkSession, text, automaton: Automaton, pruned: bool = False) -> DataFrame:
    return spark.createDataFrame(matrix_rows(text, automaton, pruned), MATRIX)



def explain_column(df: DataFrame, col: str, automaton: Automaton, pruned: bool = False) -> DataFrame:
    """(text, i, edge, cost) of every different text of a column."""
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for text in batch.column(0).to_pylist():
                i, edge, cost = zip(*matrix_rows(text, automaton, pruned))
                yield pa.RecordBatch.from_arrays([pa.array([text] * len(i)), *(pa.array(x, pa.int32()) for x in (i, edge, cost))], ["text", "i", "edge", "cost"])

    return df.select(col).filter(F.col(col).isNotNull()).distinct().mapInArrow(rows, f"text string, {MATRIX}")
