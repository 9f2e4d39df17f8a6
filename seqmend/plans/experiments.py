"""The experiments: sweeps over size, damage, length, type of damage and algorithm.

Each returns one row per setting. Accuracy and improve rate come from plain aggregations;
times are wall seconds of a repair written to the noop sink.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.baselines import dependency_only
from ..operators.kernels import BatchRepair
from ..operators.structural import mend_structure, pruned_cells, script_arrays
from ..sources import records
from ..sources.damage import corrupt, hash_order, length_group, sample_language, take_m
from . import measures

LETTERS = "abcdefghijklmnopqrstuvwxyz"
#: Carriers of the real sets: builder and alphabet of the damage; tokens have one foreign letter.
REAL = {
    "url": (records.urls, LETTERS),
    "shipment_rule": (records.shipment_strings, "APSYDTZ[O:V;]E"),
    "catalogue": (records.catalogue_lines, "K:NYT/E"),
}


@dataclass(frozen=True)
class Setting:
    carrier: str = "synthetic_3"
    m: int | None = 2_000
    mu: float = 0.05
    mean_length: int = 45
    types: str = "LRD"
    algorithm: str = "exact"
    seed: int = 1


def truth(spark: SparkSession, d: str, s: Setting, damage: tuple[float, str, str, int] | None = None) -> DataFrame:
    """m rows (id, s_o) of a carrier, all of them without m, s_e beside them where a synthetic one is damaged at once, dealt over all cores: a limit leaves one partition, and the kernel is all the work."""
    cores = spark.sparkContext.defaultParallelism
    synthetic = s.carrier.startswith("synthetic_")
    rows = records.synthetic_ids(spark, d) if synthetic else REAL[s.carrier][0](spark, d)
    rows = (rows if s.m is None else take_m(rows, "id", s.m)).repartition(cores, "id")
    return sample_language(rows, "id", records.automaton(s.carrier), s.mean_length, damage=damage) if synthetic else rows


def damaged(spark: SparkSession, d: str, s: Setting) -> DataFrame:
    if s.carrier not in REAL:
        return truth(spark, d, s, (s.mu, s.types, LETTERS, s.seed))
    return corrupt(truth(spark, d, s), "id", "s_o", s.mu, s.types, REAL[s.carrier][1], s.seed)


def repaired(spark: SparkSession, d: str, s: Setting, *others: Setting) -> DataFrame:
    """(id, s_o, s_e, s_r, cost), of settings that share carrier and algorithm"""
    rows = damaged(spark, d, s)
    for o in others:
        rows = rows.union(damaged(spark, d, o))
    out = mend_structure(rows, "s_e", records.automaton(s.carrier), s.algorithm, script=False)
    return out.withColumnRenamed("repaired", "s_r").drop("status")


def sweep(spark: SparkSession, d: str, settings: list[Setting]) -> DataFrame:
    """Quality of every setting, in one plan: carrier, m, mu, mean_length, types, algorithm, damaged, accuracy, mean_improve_rate, unnoticed."""
    out = None
    for s in settings:
        labels = [F.lit(getattr(s, c)).alias(c) for c in ("carrier", "m", "mu", "mean_length", "types", "algorithm")]
        one = measures.accuracy(repaired(spark, d, s)).select(*labels, "*")
        out = one if out is None else out.union(one)
    return out


def sizes_held(spark: SparkSession, d: str, sizes: list[int]) -> list[int]:
    """The sizes that the synthetic sets of these tables reach, and all keys where they end below the largest."""
    keys = records.synthetic_ids(spark, d).count()
    return sorted({*[m for m in sizes if m <= keys], min(keys, max(sizes))})


def sweep_size(spark: SparkSession, d: str, carriers: list[str], sizes: list[int]) -> DataFrame:
    """What ``sweep`` gives for every size of every synthetic carrier. The sets are nested, so each string is repaired once."""
    sizes, out = sizes_held(spark, d, sizes), None
    place = take_m(records.synthetic_ids(spark, d), "id", sizes[-1]).withColumn("place", F.row_number().over(Window.orderBy(*hash_order("id"))))
    for c in carriers:
        s = replace(BASE, carrier=c, m=sizes[-1])
        rows = repaired(spark, d, s).join(place, "id").withColumn("m", F.explode(F.filter(F.array(*map(F.lit, sizes)), lambda m: F.col("place") <= m)))
        labels = [F.col(x) if x == "m" else F.lit(getattr(s, x)).alias(x) for x in ("carrier", "m", "mu", "mean_length", "types", "algorithm")]
        one = measures.accuracy(rows, "m")
        one = one.select(*labels, *[x for x in one.columns if x != "m"])
        out = one if out is None else out.union(one)
    return out


def sweep_damage(spark: SparkSession, d: str, carriers: list[str], mus: list[float], m: int = 2_000) -> DataFrame:
    """What ``sweep`` gives for every damage rate of every carrier: the true strings are made once and damaged at all rates."""
    out = None
    for c in carriers:
        s = replace(BASE, carrier=c, m=m)
        alphabet = REAL[c][1] if c in REAL else LETTERS
        rows = truth(spark, d, s).withColumn("mu", F.explode(F.array(*map(F.lit, mus))))
        bad = corrupt(rows, "id", "s_o", F.col("mu"), s.types, alphabet, s.seed)
        done = mend_structure(bad, "s_e", records.automaton(c), script=False).withColumnRenamed("repaired", "s_r")
        labels = [F.col(x) if x == "mu" else F.lit(getattr(s, x)).alias(x) for x in ("carrier", "m", "mu", "mean_length", "types", "algorithm")]
        one = measures.accuracy(done, "mu")
        one = one.select(*labels, *[x for x in one.columns if x != "mu"])
        out = one if out is None else out.union(one)
    return out


def timed(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def times(spark: SparkSession, d: str, settings: list[Setting], runs: int = 3) -> list[dict]:
    """Median seconds of a repair with its script; the damaged strings are at hand."""
    out = []
    for s in settings:
        given = damaged(spark, d, s).persist()
        given.count()
        job = mend_structure(given, "s_e", records.automaton(s.carrier), s.algorithm)
        seconds = sorted(timed(job) for _ in range(runs + 1))[: runs][runs // 2]
        out.append({**{c: getattr(s, c) for c in ("carrier", "m", "mu", "mean_length", "types", "algorithm")}, "seconds": round(seconds, 3), "strings_s": round(s.m / seconds)})
        given.unpersist()
    return out


BASE = Setting()


def by_size(carriers: list[str], sizes: list[int]) -> list[Setting]:
    return [replace(BASE, carrier=c, m=m) for c in carriers for m in sizes]


def by_damage(carriers: list[str], mus: list[float], m: int = 2_000) -> list[Setting]:
    return [replace(BASE, carrier=c, mu=mu, m=m) for c in carriers for mu in mus]


def by_length(carriers: list[str], lengths: list[int], m: int | None = 2_000) -> list[Setting]:
    return [replace(BASE, carrier=c, mean_length=n, m=m) for c in carriers for n in lengths]


def by_type(carriers: list[str], m: int = 2_000) -> list[Setting]:
    return [replace(BASE, carrier=c, types=t, m=m) for c in carriers for t in "LRD"]


def by_algorithm(carriers: list[str], m: int = 2_000) -> list[Setting]:
    return [replace(BASE, carrier=c, algorithm=a, m=m) for c in carriers for a in ("exact", "pruned")]


def against_dependencies(spark: SparkSession, d: str, settings: list[Setting]) -> DataFrame:
    """Accuracy and improve rate of the repair and of both forms of the dependency-only baseline."""
    out = None
    for s in settings:
        rows, a = repaired(spark, d, s), records.automaton(s.carrier)
        for name, fixed in (("automaton", F.col("s_r")), ("cascade", dependency_only("s_e", a)), ("window", dependency_only("s_e", a, "window"))):
            one = measures.accuracy(rows.withColumn("s_r", fixed).drop("cost")).select(F.lit(s.carrier).alias("carrier"), F.lit(s.mu).alias("mu"), F.lit(name).alias("method"), "*")
            out = one if out is None else out.union(one)
    return out


def length_groups(spark: SparkSession, d: str, settings: list[Setting], least: int = 1) -> DataFrame:
    """Quality by carrier and length group over all settings, groups of fewer than ``least`` strings left out."""
    rows, alike = None, {}
    for s in settings:
        alike.setdefault((s.carrier, s.algorithm), []).append(s)
    for (carrier, _), own in alike.items():
        one = repaired(spark, d, *own).withColumn("carrier", F.lit(carrier))
        rows = one if rows is None else rows.union(one)
    hit = measures.damaged()
    mean = lambda x: F.avg(F.when(hit, x))
    exact, quiet = [F.when(x, 1.0).otherwise(0.0) for x in (F.col("s_r") == F.col("s_o"), F.col("cost") == 0)]
    return rows.groupBy("carrier", length_group("s_o").alias("length")).agg(
        F.count(F.lit(1)).alias("strings"), F.count_if(hit).alias("damaged"), mean(exact).alias("accuracy"), mean(measures.improve_rate()).alias("mean_improve_rate"), mean(quiet).alias("unnoticed")
    ).filter(F.col("strings") >= least)


def bands(spark: SparkSession, d: str, settings: list[Setting]) -> DataFrame:
    out = None
    for s in settings:
        one = measures.improve_histogram(repaired(spark, d, s)).select(F.lit(s.carrier).alias("carrier"), F.lit(s.mu).alias("mu"), F.lit(s.mean_length).alias("mean_length"), "*")
        out = one if out is None else out.union(one)
    return out


def run_times(spark: SparkSession, d: str, settings: list[Setting], runs: int = 1) -> DataFrame:
    """Wall seconds of each setting's repair as rows: they differ from run to run."""
    rows = times(spark, d, settings, runs)
    return spark.createDataFrame([tuple(r.values()) for r in rows], "carrier string, m int, mu double, mean_length int, types string, algorithm string, seconds double, strings_s long")


def speed_up(spark: SparkSession, d: str, carriers: list[str], m: int = 8_000, runs: int = 2) -> DataFrame:
    """Exact against pruned, per carrier: CPU seconds of the kernel on one core, the time saved, cells skipped, accuracy and improve rate lost."""
    out = []
    quality = {(r["carrier"], r["algorithm"]): r for r in sweep(spark, d, by_algorithm(carriers, min(m, 2_000))).collect()}
    for c in carriers:
        texts, a = [r[0] for r in damaged(spark, d, replace(BASE, carrier=c, m=m)).select("s_e").collect()], records.automaton(c)
        repair, took = BatchRepair(a), {}
        for _ in range(runs):
            for pruned in (False, True):
                began = time.thread_time()
                repair.scripts(texts, pruned)
                took.setdefault(pruned, []).append(time.thread_time() - began)
        exact, pruned = min(took[False]), min(took[True])
        cells = sum(len(t) for t in texts) * len(a.edges)
        e, p = quality[c, "exact"], quality[c, "pruned"]
        out.append((c, exact, pruned, 1 - pruned / exact, sum(pruned_cells(len(t), a) for t in texts) / max(1, cells), e["accuracy"] - p["accuracy"], e["mean_improve_rate"] - p["mean_improve_rate"]))
    return spark.createDataFrame(out, "carrier string, exact_s double, pruned_s double, saved double, cells_skipped double, accuracy_lost double, improve_lost double")


def stage_share(spark: SparkSession, d: str, carriers: list[str], m: int = 2_000) -> DataFrame:
    """Share of a repair's time, on one core, that the dynamic program takes; the rest is restoring strings and building scripts."""
    out = []
    for c in carriers:
        texts = [r[0] for r in damaged(spark, d, replace(BASE, carrier=c, m=m)).select("s_e").collect()]
        repair = BatchRepair(records.automaton(c))
        began = time.perf_counter()
        _, scripts = repair.scripts(texts)
        walked = time.perf_counter()
        script_arrays(texts, scripts, repair)
        ended = time.perf_counter()
        whole = ended - began
        out.append((c, whole, (walked - began - repair.walk_s) / whole, repair.walk_s / whole, (ended - walked) / whole))
    return spark.createDataFrame(out, "carrier string, seconds double, program double, restoration double, scripts double")
