"""Near-duplicate documents by circulant MinHash.

A document's set holds its five-word shingles. One random permutation gives each
shingle a place on a circle; a second one, shifted by 0, 1, 2, ... places, gives all
coordinates of a signature. Signatures are cut into bands; documents that agree in a
band are candidates, and candidates are confirmed on their full sets.

A group of copies costs its size, not the square of it:

1. Documents with equal sets are one node from the start, so exact copies cost a count.
2. The nodes of a bucket are compared with the bucket's most central one only: the node
   that meets most others over all of its bands, which in a group of edited copies is the
   text that they were made from, or the one nearest to it.
3. What these links join is one component. A bucket whose nodes are all in one component
   is done. The nodes of the others go through an exact join on the rarest shingles of
   their full sets, which finds every link between nodes of different components. A copy
   that has too many shingles of its own has nothing left to meet others by, so copies
   that are alike but not linked with anything drop out before the join.

So no link between different texts that share a band is lost, and with the bands below a
pair at the threshold shares none with a probability of about 1e-7 or less. What can
still grow with a square is the number of pairs of different components that share rare
shingles and are hardly below the threshold, which the join has to tell apart.

Nulls and edges: a null or blank text has the empty set and is linked with nothing; a
text of one to four words has one shingle, all of it. Rows with the same doc_id and the
same words are one node. A row with a null doc_id belongs to the component of the rows
whose set equals its own; if no such row has an id, it is linked with nothing and its
component_id is null. Rows with the same doc_id and different texts are different nodes.
Other columns may have any names and are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, settle, shuffle_partitions, slices, split_words

SHINGLE, PERCENT, BANDS, ROWS = 5, 85, 40, 5
CIRCLE_BITS = 20
SEED = 20260


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection on 64-bit words that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_sets(texts: pa.Array, width: int = SHINGLE) -> list[np.ndarray]:
    """Each text's distinct shingles as sorted 64-bit hashes."""
    owner, codes, names = split_words(texts)
    odd = np.random.default_rng(SEED).integers(1, 1 << 63, width, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    words = np.fromiter((xxhash.xxh64_intdigest(x) for x in names), np.uint64, len(names))[codes]
    starts = np.searchsorted(owner, np.arange(len(texts) + 1))
    hashes = np.zeros(max(0, len(words) - width + 1), np.uint64)
    for k in range(width):
        hashes += words[k : k + len(hashes)] * odd[k]
    hashes = mixed(hashes)
    out = []
    for a, b in zip(starts[:-1], starts[1:]):
        if b - a >= width:
            out.append(np.unique(hashes[a : b - width + 1]))
        elif b > a:
            out.append(mixed(np.array([(words[a:b] * odd[: b - a]).sum() + np.uint64(b - a)], np.uint64)))
        else:
            out.append(hashes[:0])
    return out


class CirculantMinHash:
    def __init__(self, coordinates: int, bits: int = CIRCLE_BITS, seed: int = SEED):
        circle = np.random.default_rng(seed).permutation(1 << bits).astype(np.uint32)
        self.shift = np.uint64(64 - bits)
        self.rows = np.lib.stride_tricks.sliding_window_view(np.concatenate([circle, circle[: coordinates - 1]]), coordinates)

    def __call__(self, shingles: np.ndarray) -> np.ndarray:
        """The first permutation is the hash's leading bits; row p of ``rows`` is the second one, shifted 0, 1, ... from place p."""
        places = np.unique(shingles >> self.shift).astype(np.int64)
        return np.min([self.rows[places[at : at + 2048]].min(axis=0) for at in range(0, len(places), 2048)], axis=0)


def _binary(high: np.ndarray, low: np.ndarray) -> list[bytes]:
    raw = np.stack([high, low], axis=1).astype(">u8").tobytes()
    return [raw[k : k + 16] for k in range(0, len(raw), 16)]


def signatures(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, width: int = SHINGLE) -> DataFrame:
    """doc_id, text_hash, n_shingles, node (16 bytes that name the set; null if empty), keys (a hash for each band)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        minhash = CirculantMinHash(bands * rows)
        odd = np.random.default_rng(SEED + 1).integers(1, 1 << 63, rows, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        band = np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        for batch in slices(batches):
            sets = shingle_sets(batch.column("text"), width)
            full = [k for k, s in enumerate(sets) if len(s)]
            names: list = [None] * len(sets)
            keys: list = [[]] * len(sets)
            if full:
                high = np.array([mixed(sets[k]).sum() for k in full], np.uint64)
                low = np.array([np.bitwise_xor.reduce(mixed(sets[k] + np.uint64(1))) for k in full], np.uint64)
                matrix = np.stack([minhash(sets[k]) for k in full]).reshape(len(full), bands, rows).astype(np.uint64)
                hashed = mixed((matrix * odd).sum(axis=2) + band).view(np.int64)
                for k, name, own in zip(full, _binary(high, low), hashed):
                    names[k], keys[k] = name, own
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("text_hash"), pa.array([len(s) for s in sets], pa.int64()), pa.array(names, pa.binary()), pa.array(keys, pa.list_(pa.int64()))],
                names=["doc_id", "text_hash", "n_shingles", "node", "keys"],
            )

    texts = docs.select(F.col("doc_id").cast("long"), "text", F.xxhash64("text").alias("text_hash"))
    return texts.mapInArrow(run, "doc_id long, text_hash long, n_shingles long, node binary, keys array<long>")


def full_sets(texts: DataFrame, width: int = SHINGLE) -> DataFrame:
    """For rows (node, text): (node, shingles). A text whose set isn't the node's is left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = shingle_sets(batch.column("text"), width)
            high = np.array([mixed(s).sum() for s in sets], np.uint64)
            low = np.array([np.bitwise_xor.reduce(mixed(s + np.uint64(1))) if len(s) else 0 for s in sets], np.uint64)
            same = [k for k, (a, b) in enumerate(zip(batch.column("node").to_pylist(), _binary(high, low))) if a == b]
            yield pa.RecordBatch.from_arrays([batch.column("node").take(pa.array(same, pa.int64())), pa.array([sets[k].view(np.int64) for k in same], pa.list_(pa.int64()))], names=["node", "shingles"])

    return texts.select("node", "text").mapInArrow(run, "node binary, shingles array<long>").dropDuplicates(["node"])


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b, ...) whose sets have 100 * intersection >= percent * union."""
    left = sets.select(F.col("node").alias("a"), F.col("shingles").alias("_a"))
    right = sets.select(F.col("node").alias("b"), F.col("shingles").alias("_b"))
    both = pairs.join(left, "a").filter("size(_a) > 0").join(right, "b")
    small, large = F.least(F.size("_a"), F.size("_b")), F.greatest(F.size("_a"), F.size("_b"))
    shared = F.size(F.array_intersect("_a", "_b"))
    return both.filter(100 * small >= percent * large).filter(100 * shared >= percent * (small + large - shared)).select(*pairs.columns)


def useful(entries: DataFrame) -> DataFrame:
    """Of (node, root, n, shingle, most): those whose shingle is held by another root's node of at most ``most`` shingles.

    Of each shingle the two smallest sets of different roots tell; the limit on the rank
    is taken before the shuffle, so a common shingle's rows never meet in one task.
    """
    smallest = entries.groupBy("shingle", "root").agg(F.min("n").alias("n"))
    rank = F.row_number().over(Window.partitionBy("shingle").orderBy("n", "root"))
    two = smallest.withColumn("_rank", rank).filter("_rank <= 2")
    first, second = (F.max(F.when(F.col("_rank") == k, F.struct("n", "root"))) for k in (1, 2))
    least = two.groupBy("shingle").agg(first.alias("_first"), second.alias("_second")).filter("_second is not null")
    other = F.when(F.col("_first.root") == F.col("root"), F.col("_second.n")).otherwise(F.col("_first.n"))
    return entries.join(least, "shingle").filter(F.col("most") >= other).drop("_first", "_second")


def prefix_pairs(nodes: DataFrame, percent: int, sweeps: int = 2) -> DataFrame:
    """For rows (node, root, shingles): all pairs (a, b) of different roots that can reach the threshold, with root_a and root_b.

    Shingles are ordered by how few of the nodes hold them. Two sets at the threshold
    share one within a prefix, and the first that they share leaves both enough to
    come: edits of one's own stand first. So an entry of a prefix says how large a set it
    can still be linked with (``most``), entries without such a set are swept out, and the
    rest meet by shingle and size.
    """
    rows = nodes.select("node", "root", F.size("shingles").alias("n"), F.explode("shingles").alias("shingle"))
    often = rows.groupBy("shingle").agg(F.count(F.lit(1)).alias("often"))
    place = F.row_number().over(Window.partitionBy("node").orderBy("often", "shingle"))
    left = F.col("n") - F.col("at") + 1
    most = F.floor((left * (100 + percent) - percent * F.col("n")) / percent)
    first = rows.join(often, "shingle").withColumn("at", place).filter(F.col("at") <= F.col("n") - F.ceil(percent * F.col("n") / 100) + 1)
    entries = settle(first.filter("often > 1").select("node", "root", "n", "shingle", most.alias("most")).filter("100 * most >= " + f"{percent} * n"), "prefixes")
    for _ in range(sweeps):
        entries = settle(useful(entries), "prefixes")
    part = F.floor(F.log(F.col("n").cast("double")) / math.log(100 / percent) + 1e-9)
    dealt = entries.withColumn("part", part)
    other = dealt.withColumn("part", F.explode(F.array(F.col("part"), F.col("part") + 1)))
    a, b = (x.select("part", "shingle", *[F.col(c).alias(f"{c}_{k}") for c in ("node", "root", "n", "most")]) for x, k in ((dealt, "a"), (other, "b")))
    # b is the smaller set, or of equal ones the lesser node: of a's part or the one below
    ordered = (F.col("n_b") < F.col("n_a")) | ((F.col("n_b") == F.col("n_a")) & (F.col("node_b") < F.col("node_a")))
    meets = (a["part"] == b["part"]) & (a["shingle"] == b["shingle"]) & ordered & (F.col("root_a") != F.col("root_b")) & (F.col("most_a") >= F.col("n_b")) & (F.col("most_b") >= F.col("n_a"))
    return a.join(b, meets).select(F.col("node_a").alias("a"), F.col("node_b").alias("b"), "root_a", "root_b").distinct()


def with_least(edges: DataFrame, key: str, value: str) -> DataFrame:
    """edges with m: the least value of each key. A key's rows are dealt over all partitions and meet as one row a deal."""
    dealt = edges.withColumn("_deal", F.pmod(F.xxhash64(value), F.lit(shuffle_partitions(edges.sparkSession))))
    some = dealt.groupBy(key, "_deal").agg(F.min(value).alias("m"))
    least = some.select(key, "_deal").join(some.groupBy(key).agg(F.min("m").alias("m")), key)
    return dealt.join(least, [key, "_deal"]).drop("_deal")


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) of every node of a link: root is the least node of its connected component.

    Large-star and small-star rounds in turn, each over the links alone, until a round
    changes nothing. Nodes of any type with an order.
    """
    edges = settle(links.select(F.greatest(a, b).alias("v"), F.least(a, b).alias("u")).filter("u < v").distinct(), "links")
    mark = _mark(edges)
    while True:
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = with_least(both, "u", "v").filter("v > u").select("v", F.least("m", "u").alias("u")).distinct()
        # small star: a node and its smaller neighbours, to the least of them
        down = with_least(large, "v", "u")
        ends = down.select("m", F.explode(F.array("v", "u")).alias("v")).filter("m < v")
        edges = settle(ends.select("v", F.col("m").alias("u")).distinct(), "links")
        now = _mark(edges)
        if now == mark:
            break
        mark = now
    roots = edges.select(F.col("u").alias("node"), F.col("u").alias("root")).distinct()
    return edges.select(F.col("v").alias("node"), F.col("u").alias("root")).union(roots)


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)")), F.bit_xor(F.xxhash64("v", "u"))).first())


def buckets(keys: DataFrame) -> DataFrame:
    """For rows (node, name, key): key, node, name and the most central node of the bucket, for buckets of several nodes."""
    crowded = settle(keys.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter("n > 1"), "crowded")
    met = settle(keys.join(crowded, "key"), "met")
    central = met.groupBy("node").agg(F.sum("n").alias("weight"))
    weighed = settle(met.join(central, "node").select("key", "node", "name", "weight"), "weighed")
    heads = settle(weighed.groupBy("key").agg(F.max(F.struct("weight", "node")).alias("head")), "heads")
    return weighed.join(heads, "key").select("key", "node", "name", F.col("head.node").alias("head"))


def link_components(docs: DataFrame, percent: int = PERCENT, bands: int = BANDS, rows: int = ROWS, width: int = SHINGLE) -> DataFrame:
    """One row per row of docs: doc_id, text_hash, n_shingles, node, root, component_id (the smallest doc_id of its component)."""
    signed = settle(signatures(docs, bands, rows, width), "signatures")
    nodes = settle(signed.filter("node is not null").groupBy("node").agg(F.min("doc_id").alias("name")), "nodes")
    named = signed.filter("node is not null").join(nodes, "node").filter(F.col("doc_id") == F.col("name"))
    keys = settle(named.select("node", "name", F.explode("keys").alias("key")), "band-keys").dropDuplicates(["node", "key"])
    members = settle(buckets(keys), "buckets")
    sets = _sets_of(docs, members.select("node", "name").distinct(), width)
    stars = members.filter("node <> head").select(F.least("head", "node").alias("a"), F.greatest("head", "node").alias("b")).distinct()
    roots = components(settle(confirmed(stars, sets, percent), "confirmed"))
    rooted = settle(members.select("key", "node").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), "rooted")
    apart = settle(rooted.groupBy("key").agg(F.min("root").alias("_l"), F.max("root").alias("_h")).filter("_l < _h").select("key"), "apart")
    open_nodes = settle(rooted.join(apart, "key").select("node", "root").distinct(), "open")
    more = settle(confirmed(prefix_pairs(open_nodes.join(sets, "node"), percent), sets, percent), "confirmed")
    if not more.isEmpty():
        merged = components(more, "root_a", "root_b").select(F.col("node").alias("root"), F.col("root").alias("_to"))
        roots = roots.unionByName(open_nodes.join(roots, "node", "left_anti")).join(merged, "root", "left").select("node", F.coalesce("_to", "root").alias("root"))
    grouped = settle(nodes.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), "grouped")
    least_name = settle(grouped.groupBy("root").agg(F.min("name").alias("component_id")), "components")
    by_node = settle(grouped.join(least_name, "root").select("node", "root", "component_id"), "by-node")
    given = signed.select("doc_id", "text_hash", "n_shingles", "node")
    alone = given.filter("node is null").withColumns({"root": F.lit(None).cast("binary"), "component_id": F.col("doc_id")})
    return given.filter("node is not null").join(by_node, "node").select(*alone.columns).union(alone)


def _sets_of(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    texts = docs.select(F.col("doc_id").cast("long").alias("name"), "text").join(wanted, "name")
    return settle(full_sets(texts, width), "sets")


def keep_one(docs: DataFrame, percent: int = 80, bands: int = BANDS, rows: int = ROWS, width: int = SHINGLE) -> DataFrame:
    """docs with one row of each component: the one with the smallest doc_id, of several such rows the one whose text hashes lowest.

    Rows without words, and rows without an id, stay as they are. Columns of docs may have any names.
    """
    found = link_components(docs.select("doc_id", "text"), percent, bands, rows, width)
    first = found.filter("node is not null and doc_id = component_id").groupBy("root").agg(F.min(F.struct("doc_id", "text_hash")).alias("first"))
    kept = settle(first.select("first.*").distinct(), "kept")
    words = F.coalesce(F.col("row.text").rlike(r"[^\x20\x09-\x0D]") & F.col("row.doc_id").isNotNull(), F.lit(False))
    marked = docs.select(F.struct("*").alias("row")).select("row", F.col("row.doc_id").cast("long").alias("doc_id"), F.xxhash64("row.text").alias("text_hash"), words.alias("words"))
    rank = F.row_number().over(Window.partitionBy("doc_id", "text_hash").orderBy("others"))
    others = F.xxhash64(*[F.to_json(F.struct(f"row.`{c}`")) for c in docs.columns if c not in ("doc_id", "text")], F.lit(0))
    own = marked.filter("words").withColumn("others", others).withColumn("nth", rank).filter("nth = 1").join(kept, ["doc_id", "text_hash"])
    return own.select("row.*").union(marked.filter("not words").select("row.*"))


def op9_minhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = link_components(documents(spark, sf_dir).select("doc_id", "text"))
    same: Column = F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))
    return found.select("doc_id", "n_shingles", "component_id", same.alias("kept"))
