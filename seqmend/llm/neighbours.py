"""Approximate nearest neighbours by balanced posting lists.

Vectors are parted into posting lists around centroids. The centroids come from a
bounded sample, split again and again until no part is large, so that lists are balanced.
They are searched through a neighbour graph that every executor holds. A vector near a
border is put into several lists: those whose centroid is hardly farther than the
nearest one and not in the same direction as one already taken. A query looks into the lists whose
centroid is at most a given ratio farther than its nearest one, and goes on to the next nearest
ones until the lists taken hold k + 1 different ids: it finds fewer than k rows only where there
are no more candidates. The number of lists follows from the number of rows, and the number of
lists that a query may read from the number of lists: both grow with the table.

Equal vectors are one entry with the k + 1 smallest ids: no query needs more of them,
whatever their number. Equal queries are searched once. Lists larger than ``CHUNK``, and
lists that more queries read, are searched in parts by different tasks. The number of lists
follows from the number of rows, as far as the sample can place centroids, and the number of
lists that a query may read from the number of lists. All rows are indexed; the sample only places the
centroids. With one list, or ``probes`` as large as their number and no bound on the ratio,
the search is exact.

Vectors that are null, zero or empty, or hold null or non-finite components, and vectors
of another dimension than the sample's commonest take no part, as query or as candidate.
A null id takes no part. Rows with the same id and different vectors are separate
candidates of that id, of which the nearest counts. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import settle, shipped

#: Vectors that place the centroids; part size at which splitting stops; most centroids that so many vectors can place; rows of the table for a list.
SAMPLE, PART, CENTROIDS, LIST_ROWS = 50_000, 250, 4_096, 2_000
#: A query may read PROBE_SHARE of the lists, LEAST_PROBES at least, as far as the ratio lets it.
REPLICAS, BORDER_RATIO, LEAST_PROBES, PROBE_SHARE, PROBE_RATIO, CHUNK = 4, 1.2, 128, 0.5, 2.0, 4_096


def unit(x: np.ndarray) -> np.ndarray:
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def split(points: np.ndarray, most: int, rng: np.random.Generator, ways: int = 8) -> list[np.ndarray]:
    """Centroids of parts of at most ``most`` points: k-means again in every part that is larger."""
    if len(points) <= most:
        return [points.mean(axis=0)]
    ways = min(ways, -(-len(points) // most))
    centres = points[rng.choice(len(points), ways, replace=False)]
    for _ in range(8):
        own = np.argmax(points @ centres.T - (centres * centres).sum(axis=1) / 2, axis=1)
        centres = np.stack([points[own == k].mean(axis=0) if (own == k).any() else centres[k] for k in range(ways)])
    parts = [points[own == k] for k in range(ways)]
    if max(map(len, parts)) == len(points):  # all alike: halves will do
        parts = [points[: len(points) // 2], points[len(points) // 2 :]]
    return [c for part in parts if len(part) for c in split(part, most, rng, ways)]


class CentroidGraph:
    """Centroids with links to their nearest and to some random others; best-first search for many points at once."""

    def __init__(self, centres: np.ndarray, links: int = 24, seed: int = 1):
        self.centres = centres
        n, rng = len(centres), np.random.default_rng(seed)
        square = (centres * centres).sum(axis=1)
        near = []
        for at in range(0, n, 512):
            gap = square - 2 * centres[at : at + 512] @ centres.T
            near.append(np.argsort(gap, axis=1, kind="stable")[:, : links + 1])
        self.links = np.concatenate([np.concatenate(near), rng.integers(0, n, (n, min(8, n)))], axis=1)
        self.entry = np.unique(np.concatenate([[0], rng.integers(0, n, min(16, n))]))

    def search(self, points: np.ndarray, k: int, beam: int = 96) -> tuple[np.ndarray, np.ndarray]:
        """For each point the k nearest centroids found, nearest first, and their distances."""
        n, m = len(points), len(self.centres)
        k, beam = min(k, m), min(max(beam, k), m)
        far = np.float64(np.inf)
        distance = np.full((n, m), far)
        opened = np.zeros((n, m), bool)
        square = (points * points).sum(axis=1)
        own = (self.centres * self.centres).sum(axis=1)
        start = self.entry
        distance[:, start] = square[:, None] - 2 * points @ self.centres[start].T + own[start]
        rows = np.arange(n)
        while len(rows):
            here = np.where(opened[rows], far, distance[rows])
            pick = np.argpartition(here, min(3, m - 1), axis=1)[:, : min(4, m)]
            edge = np.partition(distance[rows], beam - 1, axis=1)[:, beam - 1]
            best = np.take_along_axis(here, pick, axis=1)
            live = (best < far) & (best <= edge[:, None])
            keep = live.any(axis=1)
            rows, pick, live = rows[keep], pick[keep], live[keep]
            if not len(rows):
                break
            opened[rows[:, None], pick] |= live
            to = self.links[pick].reshape(len(rows), -1)
            gap = square[rows, None] - 2 * np.einsum("nd,nkd->nk", points[rows], self.centres[to]) + own[to]
            distance[rows[:, None], to] = gap
        nearest = np.argsort(distance, axis=1, kind="stable")[:, :k]
        return nearest, np.sqrt(np.maximum(np.take_along_axis(distance, nearest, axis=1), 0))

    def border_lists(self, points: np.ndarray, replicas: int, ratio: float) -> list[list[int]]:
        """Lists of each vector: its nearest, and others about as near that no list taken is nearer to."""
        found, gap = self.search(points, 2 * replicas + 4)
        out = []
        for ids, d in zip(found, gap):
            taken = [int(ids[0])]
            for c, x in zip(ids[1:], d[1:]):
                if len(taken) == replicas or x > ratio * d[0] + 1e-12:
                    break
                if all(((self.centres[c] - self.centres[t]) ** 2).sum() > x * x for t in taken):
                    taken.append(int(c))
            out.append(taken)
        return out

    def filled(self, points: np.ndarray, found: np.ndarray, near: np.ndarray, held: dict[int, list[int]], least: int) -> list[list[int]]:
        """Lists of each point: those that are near, then the next nearest ones until all hold ``least`` different ids."""
        out = []
        for point, ids, wanted in zip(points, found, near):
            taken = ids[wanted].tolist()
            seen = set().union(*(held.get(c, ()) for c in taken))
            if len(seen) < least:
                for c in np.argsort(((self.centres - point) ** 2).sum(axis=1), kind="stable").tolist():
                    if c in held and c not in taken:
                        taken.append(c)
                        seen.update(held[c])
                        if len(seen) >= least:
                            break
            out.append(taken)
        return out


def usable(vectors: DataFrame, dimension: int | None = None) -> DataFrame:
    e = F.col("embedding")
    fine = F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(e, lambda x: x != 0)
    rows = vectors.select(F.col("vec_id").cast("long"), e).filter(F.col("vec_id").isNotNull() & e.isNotNull()).filter(F.coalesce(fine, F.lit(False)))
    return rows.filter(F.size("embedding") == dimension) if dimension else rows


def fit(vectors: DataFrame, sample: int = SAMPLE, part: int = PART, centroids: int = CENTROIDS) -> CentroidGraph | None:
    """Centroids of the rows whose ids hash lowest, ``sample`` of them: one for ``part`` of these or for LIST_ROWS rows, whichever are more."""
    rows = usable(vectors).orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).select("embedding").collect()
    if not rows:
        return None
    sizes = [len(r[0]) for r in rows]
    dimension = max(set(sizes), key=lambda x: (sizes.count(x), x))
    points = unit(np.unique(np.array([r[0] for r in rows if len(r[0]) == dimension], np.float64), axis=0))
    lists = min(centroids, max(1, len(points) // part, vectors.count() // LIST_ROWS if len(rows) == sample else 0))
    most = max(-(-len(points) // centroids), min(part, len(points) // lists)) if lists > 1 else part
    return CentroidGraph(np.stack(split(points, max(1, most), np.random.default_rng(0))))


def distinct_vectors(rows: DataFrame, k: int) -> DataFrame:
    """One row per different vector: entry, embedding, ids (its k + 1 smallest)."""
    named = rows.withColumn("entry", F.concat(F.hex(F.xxhash64("embedding")), F.hex(F.xxhash64(F.lit(3), "embedding"))))
    # repeated rows of an id count once; the vectors themselves are shuffled only by entry
    rank = F.row_number().over(Window.partitionBy("entry").orderBy("vec_id"))
    few = named.select("entry", "vec_id").distinct().withColumn("_rank", rank).filter(F.col("_rank") <= k + 1)
    ids = few.groupBy("entry").agg(F.array_sort(F.collect_list("vec_id")).alias("ids"))
    return named.groupBy("entry").agg(F.first("embedding").alias("embedding")).join(ids, "entry").select("entry", "embedding", "ids")


def search(vectors: DataFrame, queries: DataFrame, k: int = 5, graph: CentroidGraph | None = None, replicas: int = REPLICAS, border: float = BORDER_RATIO, probes: int | None = None, ratio: float = PROBE_RATIO) -> DataFrame:
    """query_id, rank, vec_id, score: the k candidates of largest cosine for each row of queries, its own id left out."""
    graph = graph or fit(vectors)
    schema = "query_id long, rank int, vec_id long, score double"
    if graph is None:
        return vectors.sparkSession.createDataFrame([], schema)
    probes = probes or max(LEAST_PROBES, int(np.ceil(PROBE_SHARE * len(graph.centres))))
    dimension, shared = graph.centres.shape[1], shipped(vectors.sparkSession, graph)

    def posted(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = shared()
        for frame in frames:
            for at in range(0, len(frame), 512):
                some = frame.iloc[at : at + 512]
                points = unit(np.array(some["embedding"].tolist(), np.float64))
                lists = own.border_lists(points, replicas, border)
                rows = np.repeat(np.arange(len(some)), [len(x) for x in lists])
                yield some.iloc[rows].assign(cell=[c for x in lists for c in x])

    def holding(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        some: dict[int, set] = {}
        for frame in frames:
            for c, ids in zip(frame["cell"], frame["ids"]):
                own = some.setdefault(c, set())
                if len(own) <= k:
                    own.update(ids)
        yield pd.DataFrame({"cell": list(some), "ids": [list(x) for x in some.values()]})

    def probing(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, ids_of = shared(), held()
        for frame in frames:
            for at in range(0, len(frame), 512):
                some = frame.iloc[at : at + 512]
                points = unit(np.array(some["embedding"].tolist(), np.float64))
                found, gap = own.search(points, probes, beam=2 * probes)
                lists = own.filled(points, found, gap <= ratio * gap[:, :1] + 1e-12, ids_of, k + 1)
                rows = np.repeat(np.arange(len(some)), [len(x) for x in lists])
                yield some.iloc[rows].assign(cell=[c for x in lists for c in x])

    entries = settle(distinct_vectors(usable(vectors, dimension), k), "vectors")
    asked = usable(queries, dimension)
    asked = asked.withColumn("entry", F.concat(F.hex(F.xxhash64("embedding")), F.hex(F.xxhash64(F.lit(3), "embedding"))))
    kinds = asked.groupBy("entry").agg(F.first("embedding").alias("embedding"))
    posts = settle(entries.select("entry", "embedding", "ids").mapInPandas(posted, "entry string, embedding array<float>, ids array<long>, cell long"), "postings")
    # k + 1 ids of each list, all of a smaller one, tell when a query has lists enough
    some = posts.select("cell", "ids").mapInPandas(holding, "cell long, ids array<long>")
    few = some.groupBy("cell").agg(F.slice(F.array_distinct(F.flatten(F.collect_list("ids"))), 1, k + 1).alias("ids"))
    held = shipped(vectors.sparkSession, {r["cell"]: r["ids"] for r in few.collect()})
    parts = posts.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / CHUNK).cast("int").alias("parts"))
    probed = settle(kinds.mapInPandas(probing, "entry string, embedding array<float>, cell long").select("entry", "cell"), "probes")
    # lists and the queries that read them are both cut: a task holds CHUNK vectors of either at most
    turns = probed.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / CHUNK).cast("int").alias("turns"))
    cuts = settle(parts.join(turns, "cell"), "cuts")
    cut = lambda by, into: F.pmod(F.xxhash64(by), F.col(into)).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    left = posts.join(cuts, "cell").withColumn("part", cut("entry", "parts")).withColumn("turn", each("turns")).select("cell", "part", "turn", "embedding", "ids")
    asking = probed.join(cuts, "cell").join(kinds, "entry").withColumn("turn", cut("entry", "turns")).withColumn("part", each("parts"))
    right = asking.select("cell", "part", "turn", F.col("entry").alias("asked"), F.col("embedding").alias("query"))

    def compare(candidates: pd.DataFrame, wanted: pd.DataFrame) -> pd.DataFrame:
        columns = ["asked", "vec_id", "score"]
        if candidates.empty or wanted.empty:
            return pd.DataFrame({"asked": pd.Series(dtype=str), "vec_id": pd.Series(dtype="int64"), "score": pd.Series(dtype="float64")})
        held, rows = np.array(candidates["embedding"].tolist(), np.float64), []
        size, ids = np.sqrt((held * held).sum(axis=1)), candidates["ids"].tolist()
        for name, query in zip(wanted["asked"], wanted["query"]):
            q = np.asarray(query, np.float64)
            rough = held @ q / size
            want = min(k + 1, len(rough))
            while True:
                least = np.partition(rough, len(rough) - want)[len(rough) - want]
                near = np.flatnonzero(rough >= least - 1e-9 * max(1.0, abs(least)))
                # an id may have several vectors: go on until there are k + 1 different ids
                if want == len(rough) or len({i for c in near for i in ids[c]}) > k:
                    break
                want = min(2 * want, len(rough))
            # equal vectors get equal scores: the same sum in the same order
            exact = (held[near] * q).sum(axis=1) / (size[near] * np.sqrt((q * q).sum()))
            mine: dict[int, float] = {}
            for s, i in sorted((-s, i) for s, c in zip(exact, near) for i in ids[c]):
                mine.setdefault(i, -s)
            rows += [(name, i, s) for i, s in list(mine.items())[: k + 1]]
        return pd.DataFrame(rows, columns=columns)

    met = left.groupBy("cell", "part", "turn").cogroup(right.groupBy("cell", "part", "turn")).applyInPandas(compare, "asked string, vec_id long, score double")
    met = met.groupBy("asked", "vec_id").agg(F.max("score").alias("score"))
    order = [F.desc("score"), F.asc("vec_id")]
    top = met.withColumn("_rank", F.row_number().over(Window.partitionBy("asked").orderBy(*order))).filter(F.col("_rank") <= k + 1)
    lists = top.groupBy("asked").agg(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("s"), "vec_id"))).alias("found"))
    each = asked.select(F.col("vec_id").alias("query_id"), F.col("entry").alias("asked")).distinct().join(lists, "asked")
    own = F.slice(F.filter("found", lambda x: x["vec_id"] != F.col("query_id")), 1, k)
    out = each.select("query_id", F.posexplode(own).alias("rank", "hit"))
    return out.select("query_id", (F.col("rank") + 1).cast("int").alias("rank"), "hit.vec_id", (-F.col("hit.s")).alias("score"))


def op4_posting_list_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return search(vectors, vectors.filter(F.col("vec_id") % 50 == 0))
