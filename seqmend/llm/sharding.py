"""Sharding by a consistent-hash ring with virtual nodes and bounded loads [native].

A key's hash is its place on a ring; each shard stands on the ring at many virtual
nodes and owns the arcs before them. A key goes to the next node clockwise whose shard
has room: loads are bytes and no shard takes more than (1 + slack) of the mean, so the
law is ``bytes``. The hash space is divided into a fixed number of cells, and cells
are placed as a whole: what the driver holds is one weight per cell, bounded by the
``cells`` parameter however large the table is. Equal texts share a key and so a cell; a
cell that outweighs ``whole`` of a mean shard is divided by a hash of doc_id.

Cells are placed by falling weight, ties by place on the ring, so that the last ones
fill what room is left. A cell for which no shard has room (few, large documents)
goes to the least loaded shard.

Nulls: a null text has 8 bytes and the checksum of the empty text. A null doc_id is
numbered first. Equal rows get slots of their own. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import array_literal, documents, number_within, settle

SHARDS, VIRTUAL_NODES, CELLS, SLACK = 24, 128, 1 << 16, 0.0025


def ring(shards: int, virtual_nodes: int, cells: int) -> tuple[list[float], list[list[int]]]:
    """Places of the virtual nodes in cells, and for each the shards in the order met clockwise from it."""
    nodes = sorted((int.from_bytes(hashlib.sha256(f"{s}/{v}".encode()).digest()[:8], "big") / 2**64 * cells, s) for s in range(shards) for v in range(virtual_nodes))
    met: list[list[int]] = [[] for _ in nodes]
    seen: list[int] = []
    for k in range(2 * len(nodes) - 1, -1, -1):
        shard = nodes[k % len(nodes)][1]
        seen = [shard, *(x for x in seen if x != shard)]
        if k < len(nodes):
            met[k] = seen
    return [at for at, _ in nodes], met


def place(weights: list[tuple[int, float, int]], shards: int = SHARDS, virtual_nodes: int = VIRTUAL_NODES, cells: int = CELLS, slack: float = SLACK) -> dict[int, int]:
    """Shard of each (cell, place on the ring, weight)."""
    at, met = ring(shards, virtual_nodes, cells)
    load, room = [0] * shards, (1 + slack) * sum(w for _, _, w in weights) / shards
    out = {}
    for cell, where, weight in sorted(weights, key=lambda x: (-x[2], x[1], x[0])):
        k = bisect_left(at, where) % len(at)
        shard = next((s for s in met[k] if load[s] + weight <= room), None)
        if shard is None:
            shard = min(range(shards), key=lambda s: (load[s], s))
        load[shard] += weight
        out[cell] = shard
    return out


def shard_by_ring(docs: DataFrame, shards: int = SHARDS, virtual_nodes: int = VIRTUAL_NODES, cells: int = CELLS, slack: float = SLACK, whole: float = 0.5) -> DataFrame:
    """One row per document: doc_id, size, text_crc32, shard, slot."""
    text = F.coalesce("text", F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("_text"))
    rows = settle(rows.withColumn("_cell", F.shiftrightunsigned("_text", 1) % cells), "ring-keys")
    load = {r["_cell"]: r["w"] for r in rows.groupBy("_cell").agg(F.sum("size").alias("w")).collect()}  # at most ``cells`` rows
    mean = sum(load.values()) / shards
    heavy, first, last = {c: w for c, w in sorted(load.items()) if w > whole * mean}, {}, cells
    for c, w in heavy.items():
        first[c] = (last, 1 + int(64 * w / mean))
        last += first[c][1]
    # where: the place on the ring; parts of a heavy cell begin at spread places
    weights = [(c, float(c), w) for c, w in load.items() if c not in heavy]
    if heavy:
        c = F.col("_cell").cast("int")
        base = F.coalesce(*[F.when(c == k, F.lit(v[0])) for k, v in first.items()], F.lit(0))
        parts = F.coalesce(*[F.when(c == k, F.lit(v[1])) for k, v in first.items()], F.lit(1))
        part = (base + F.pmod(F.xxhash64(F.lit(1), "doc_id"), parts)).cast("long")
        rows = rows.withColumn("_cell", F.when(c.isin(list(heavy)), part).otherwise(F.col("_cell")))
        own = rows.filter(F.col("_cell") >= cells).groupBy("_cell").agg(F.sum("size").alias("w")).collect()
        weights += [(r["_cell"], (r["_cell"] * 40503) % cells + 0.5, r["w"]) for r in own]
    shard = place(weights, shards, virtual_nodes, cells, slack)
    table = array_literal([shard.get(c, 0) for c in range(last)], "int")
    placed = rows.withColumn("shard", F.element_at(table, (F.col("_cell") + 1).cast("int")))
    return number_within(placed, ["shard"], [F.col("doc_id"), F.col("_text"), F.col("size")], "slot").drop("_cell", "_text")


def op8_ring_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shard_by_ring(documents(spark, sf_dir).select("doc_id", "text"))
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
