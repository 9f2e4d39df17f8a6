"""Fingerprints, neighbours, mixing, sharding and near-duplicates against plain versions of themselves, and the pipeline."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from seqmend.llm import minhash, mixing, neighbours, sharding, spots
from seqmend.llm.common import number_within

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


# --- op1


def plain_spots(text):
    words = re.sub(r"[^\w]|_", " ", text.lower()).split()
    out = set()
    for k, w in enumerate(words):
        if w in spots.ANCHORS:
            near = words[k + 1 : k + 1 + spots.CHAIN + spots.REACH]
            out.add(" ".join([w, *[x for x in near if x not in spots.ANCHORS][: spots.CHAIN]]))
    return out or ({text} if text else set())


def jaccard(a, b):
    return len(a & b) / len(a | b) if a | b else 1.0


def check_spots(rows, docs):
    """docs in falling doc_id."""
    got = {r["doc_id"]: r for r in rows}
    for k, (doc_id, text) in enumerate(docs):
        after = docs[(k + 1) % len(docs)][1]
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        r = got[doc_id]
        assert r["n_chars"] == len(text) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert abs(r["near_edited"] - jaccard(plain_spots(text), plain_spots(edited))) < 1e-6
        assert abs(r["near_next"] - jaccard(plain_spots(text), plain_spots(after))) < 1e-6


def test_spots(spark, data, edge_docs, no_docs, texts, tmp_path):
    rows = spots.op1_spot_signatures(spark, data).collect()
    check_spots(rows, texts)
    by_text, own = defaultdict(set), {r["doc_id"]: r["fingerprint"] for r in rows}
    for doc_id, text in texts:
        by_text[text].add(own[doc_id])
    assert all(len(x) == 1 for x in by_text.values())
    for name, docs in (("edge", edge_docs), ("none", no_docs), ("one", edge_docs.filter("doc_id = 5"))):
        docs.write.parquet(f"{tmp_path}/{name}/documents.parquet")
        got = spots.op1_spot_signatures(spark, f"{tmp_path}/{name}").collect()
        assert len(got) == docs.count()
    assert got[0]["near_next"] == 1.0
    pairs = spots.near_duplicates(spark.read.parquet(f"{data}/documents.parquet")).collect()
    sets = {frozenset(plain_spots(t)) for _, t in texts if t}
    want = sum(jaccard(a, b) >= 0.8 for a in sets for b in sets if id(a) < id(b))
    assert len(pairs) == want


# --- op4


def exact_neighbours(ids, x, k):
    size = np.sqrt((x * x).sum(axis=1))
    out = {}
    for q in range(len(ids)):
        if ids[q] % 50 == 0:
            score = (x * x[q]).sum(axis=1) / (size * size[q])
            out[ids[q]] = [ids[j] for j in sorted((j for j in range(len(ids)) if ids[j] != ids[q]), key=lambda j: (-score[j], ids[j]))[:k]]
    return out


def test_neighbours(spark, data):
    import duckdb

    ids, x = zip(*duckdb.sql(f"SELECT vec_id, embedding FROM '{data}/embeddings.parquet' ORDER BY 1").fetchall())
    want = exact_neighbours(ids, np.array(x, np.float64), 5)
    got = defaultdict(list)
    for r in neighbours.op4_posting_list_search(spark, data).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append(r["vec_id"])
    assert set(got) == set(want) and all(len(v) == 5 for v in got.values())
    assert sum(len(set(got[q]) & set(want[q])) for q in want) >= 0.9 * 5 * len(want)


def test_neighbours_recall_and_edges(spark):
    rng = np.random.default_rng(5)
    centres = rng.normal(size=(30, 16))
    x = (centres[rng.integers(0, 30, 3_000)] + 0.6 * rng.normal(size=(3_000, 16))).astype(np.float32)
    x[1_000:1_400] = x[50]  # one large group of copies, a query among them
    rows = [(k, v.tolist(), k % 3) for k, v in enumerate(x)]
    bad = [(5_000, None, 1), (5_050, [0.0] * 16, 1), (5_100, [float("nan")] * 16, 1), (5_150, [None] * 16, 1), (5_200, [1.0, 2.0], 1), (None, x[0].tolist(), 1), (5_250, [], 1), (5_300, [float("inf")] * 16, 0)]
    df = spark.createDataFrame(rows + bad, "vec_id long, embedding array<float>, label int")
    graph = neighbours.fit(df, part=40)
    assert len(graph.centres) > 40
    got = defaultdict(list)
    for r in neighbours.search(df, df.filter("vec_id % 50 = 0"), graph=graph, probes=16).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append(r["vec_id"])
    want = exact_neighbours(list(range(3_000)), x.astype(np.float64), 5)
    assert set(got) == set(want)
    assert sum(len(set(got[q]) & set(want[q])) for q in want) >= 0.9 * 5 * len(want)
    assert got[50] == [1_000, 1_001, 1_002, 1_003, 1_004] and got[1_050][:2] == [50, 1_000]
    assert neighbours.search(df.filter("vec_id > 5000"), df.filter("vec_id > 5000")).count() == 0
    few = df.filter("vec_id in (0, 1, 2)")
    assert neighbours.search(few, few.filter("vec_id = 0")).count() == 2


def test_neighbours_of_small_groups(spark):
    """Tight groups of three, far from all else, get lists of their own; the ratio rule must not stop there."""
    rng = np.random.default_rng(0)
    topics = rng.normal(size=(10, 64))
    x = np.repeat(topics, 700, axis=0) + 0.5 * rng.normal(size=(7_000, 64))
    triples = np.repeat(rng.normal(size=(8, 64)), 3, axis=0) + 0.001 * rng.normal(size=(24, 64))
    rows = [(k, v.tolist()) for k, v in enumerate(np.concatenate([x, triples]).astype(np.float32))]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(4)
    got = defaultdict(list)
    for r in neighbours.search(df, df.filter("vec_id >= 7000"), graph=neighbours.fit(df, part=50)).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append(r["vec_id"])
    assert sorted(got) == list(range(7_000, 7_024)) and all(len(set(v)) == 5 for v in got.values())
    assert all(set(v[:2]) == {7_000 + (q - 7_000) // 3 * 3 + j for j in range(3)} - {q} for q, v in got.items())


def test_neighbours_of_repeated_rows(spark):
    """Rows that stand six times, and ids with many different vectors, leave room for the other ids."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(60, 16))
    x[:9] = x[0]  # nine ids share a vector
    rows = [(k, v) for k, v in enumerate(x.astype(np.float32).tolist())] * 6
    rows += [(100, (x[20] + 1e-3 * rng.normal(size=16)).astype(np.float32).tolist()) for _ in range(12)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(4)
    got = defaultdict(list)
    for r in neighbours.search(df, df.filter("vec_id in (0, 3, 20)")).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append(r["vec_id"])
    assert got[0] == [1, 2, 3, 4, 5] and got[3] == [0, 1, 2, 4, 5]
    assert got[20][0] == 100 and len(set(got[20])) == 5
    names, flat = [k for k, _ in rows[:60]], np.array([v for _, v in rows[:60]], np.float64)
    score = (flat * flat[20]).sum(axis=1) / np.sqrt((flat * flat).sum(axis=1))
    assert got[20][1:] == sorted((k for k in names if k != 20), key=lambda k: (-score[k], k))[:4]


# --- op7


def plain_targets(sizes, budget=1.5, epochs=2):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    target, left = {}, budget * sum(sizes.values())
    rest = set(order)
    while rest:
        share = {s: left * weight[s] / sum(weight[x] for x in rest) for s in rest}
        full = {s for s in rest if share[s] >= epochs * sizes[s]}
        if not full:
            return target | share
        for s in full:
            target[s] = float(epochs * sizes[s])
            left -= target[s]
        rest -= full
    return target


@pytest.mark.parametrize("source", ["data", "edge"])
def test_mixing(spark, data, edge_docs, source):
    docs = spark.read.parquet(f"{data}/documents.parquet") if source == "data" else edge_docs
    got = mixing.mix(docs).collect()
    sizes, taken = Counter(), Counter()
    for r in docs.collect():
        sizes[r["source"]] += len(re.findall(mixing.WORD, r["text"] or ""))
    want = plain_targets(sizes)
    for r in got:
        taken[r["source"]] += r["taken"]
        assert abs(r["target"] - want[r["source"]]) < 1e-6 * max(1, want[r["source"]]) and r["source_size"] == sizes[r["source"]]
        assert 0 <= r["taken"] <= 2 * r["size"]
    assert len(got) == docs.count() and all(abs(taken[s] - want[s]) <= 1 for s in sizes)
    again = mixing.mix(docs.repartition(3)).select("doc_id", "size", "taken").collect()
    assert sorted(map(str, again)) == sorted(str(r) for r in mixing.mix(docs).select("doc_id", "size", "taken").collect())
    served = mixing.served(docs)
    words = Counter()
    for r in served.collect():
        words[r["source"]] += len(re.findall(mixing.WORD, r["text"] or ""))
    largest = max(len(re.findall(mixing.WORD, r["text"] or "")) for r in docs.collect())
    assert served.columns == docs.columns and all(abs(words[s] - want[s]) <= largest for s in sizes)


def test_mixing_equals_a_queue_served_in_order(spark, data):
    """Serve copies by virtual time one by one and stop at the budget: the same words of the same documents."""
    docs = spark.read.parquet(f"{data}/documents.parquet")
    rows = mixing.mix(docs).collect()
    copies = sorted((r["virtual_finish"] + e * r["source_size"] / r["weight"], r["virtual_start"] + e * r["source_size"] / r["weight"], r["doc_id"], r["size"], r["weight"]) for r in rows for e in range(2))
    left, taken = 1.5 * sum(r["size"] for r in rows), Counter()
    level = rows[0]["level"]
    for finish, start, doc_id, size, weight in copies:
        if finish <= level + 1e-9:
            taken[doc_id] += size
            left -= size
    for finish, start, doc_id, size, weight in copies:
        if start < level < finish - 1e-9:
            taken[doc_id] += int((level - start) * weight + 1e-6)
            left -= (level - start) * weight
    assert abs(left) < 1e-3 and {r["doc_id"]: r["taken"] for r in rows} == {r["doc_id"]: taken[r["doc_id"]] for r in rows}


def test_mixing_does_not_depend_on_the_number_of_partitions(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    was, seen = spark.conf.get("spark.sql.shuffle.partitions"), []
    try:
        for n in (was, "3", "37"):
            spark.conf.set("spark.sql.shuffle.partitions", n)
            seen.append({r["doc_id"]: (r["taken"], r["before"]) for r in mixing.mix(docs).collect()})
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", was)
    assert seen[0] == seen[1] == seen[2]


def test_served_takes_any_column_names(spark):
    names = ["_id", "_th", "_times", "_time", "id", "th", "src", "time", "row", "nth", "size", "level", "weight"]
    df = spark.createDataFrame([(1, "a b c", "x", 1), (2, None, None, 2), (3, "d e", "y", 3)], "doc_id long, text string, source string, n int").select("*", *[F.col("n").alias(x) for x in names])
    got = mixing.served(df)
    assert got.columns == df.columns and {tuple(r)[3:] for r in got.collect()} <= {(n,) * (1 + len(names)) for n in (1, 2, 3)}


def test_mixing_nothing(no_docs):
    assert mixing.mix(no_docs).count() == 0 and mixing.served(no_docs).count() == 0


# --- op8


def check_shards(rows, n=24):
    slots, load = defaultdict(list), Counter()
    for r in rows:
        slots[r["shard"]].append(r["slot"])
        load[r["shard"]] += r["size"]
    assert all(sorted(v) == list(range(len(v))) for v in slots.values()) and set(slots) <= set(range(n))
    return [load[k] for k in range(n)]


def plain_ring(docs, shards=24, nodes=128, cells=1 << 16, slack=0.0025):
    """Shard of each (doc_id, text), cell by cell, walking the ring node by node."""
    hashed = lambda data, seed=42: xxhash.xxh64(data, seed=seed).intdigest()
    signed = lambda h: h - (1 << 64) if h >> 63 else h
    ring = sorted((int.from_bytes(hashlib.sha256(f"{s}/{v}".encode()).digest()[:8], "big") / 2**64 * cells, s) for s in range(shards) for v in range(nodes))
    size = lambda text: len((text or "").encode()) + 8
    own = [(hashed((text or "").encode()) >> 1) % cells for _, text in docs]
    weight = Counter()
    for c, (_, text) in zip(own, docs):
        weight[c] += size(text)
    mean, end, parts = sum(weight.values()) / shards, cells, {}
    for c in sorted(weight):
        if weight[c] > mean / 2:
            parts[c] = (end, 1 + int(64 * weight[c] / mean))
            end += parts[c][1]
    for k, (doc_id, _) in enumerate(docs):
        if own[k] in parts:
            first, n = parts[own[k]]
            one = hashed((1).to_bytes(4, "little"))
            own[k] = first + signed(one if doc_id is None else hashed(doc_id.to_bytes(8, "little", signed=True), one)) % n
    weight = Counter()
    for c, (_, text) in zip(own, docs):
        weight[c] += size(text)
    where = {c: float(c) if c < cells else c * 40503 % cells + 0.5 for c in weight}
    load, room, found = [0] * shards, (1 + slack) * sum(weight.values()) / shards, {}
    for c in sorted(weight, key=lambda c: (-weight[c], where[c], c)):
        start = next((k for k, (at, _) in enumerate(ring) if at >= where[c]), 0)
        free = (s for _, s in ring[start:] + ring[:start] if load[s] + weight[c] <= room)
        found[c] = next(free, None)
        if found[c] is None:
            found[c] = load.index(min(load))
        load[found[c]] += weight[c]
    return [found[c] for c in own]


def test_sharding_equals_a_walk_round_the_ring(spark, data, edge_docs):
    """Shards of the given documents, of a table with one text in a third of its rows, and of the edge cases."""
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{data}/documents.parquet").collect()]
    assert {r["doc_id"]: r["shard"] for r in sharding.op8_ring_sharding(spark, data).collect()} == dict(zip([x for x, _ in docs], plain_ring(docs)))
    many = [(k, "same text" if k % 3 == 0 else f"text {k}") for k in range(3_000)]
    for rows in (many, [(r["doc_id"], r["text"]) for r in edge_docs.select("doc_id", "text").collect()]):
        got = sharding.shard_by_ring(spark.createDataFrame(rows, "doc_id long, text string")).collect()
        want = Counter((doc_id, len((text or "").encode()) + 8, zlib.crc32((text or "").encode()), s) for (doc_id, text), s in zip(rows, plain_ring(rows)))
        assert Counter((r["doc_id"], r["size"], r["text_crc32"], r["shard"]) for r in got) == want


def test_sharding(spark, data, edge_docs, no_docs):
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{data}/documents.parquet").collect()}
    rows = sharding.op8_ring_sharding(spark, data).collect()
    check_shards(rows)
    assert all(r["size"] == len(docs[r["doc_id"]].encode()) + 8 and r["text_crc32"] == zlib.crc32(docs[r["doc_id"]].encode()) for r in rows)
    many = spark.range(6_000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "same text").otherwise(F.concat(F.lit("text "), F.col("id").cast("string"))).alias("text"))
    load = check_shards(sharding.shard_by_ring(many).collect())
    assert max(load) <= 1.01 * sum(load) / 24 and min(load) >= 0.9 * sum(load) / 24
    assert check_shards(sharding.shard_by_ring(edge_docs).collect()) and sharding.shard_by_ring(no_docs).count() == 0


def test_ring_bounds_and_movement():
    rng = random.Random(1)
    weights = [(k, float(k), rng.randint(1, 50)) for k in range(4_000)]
    one, more = (sharding.place(weights, n, 64, 4_000, 0.05) for n in (10, 11))
    load = Counter()
    for k, _, w in weights:
        load[one[k]] += w
    assert max(load.values()) <= 1.05 * sum(load.values()) / 10
    assert sum(one[k] != more[k] for k in one) < 0.35 * len(one)


def test_numbers_have_no_gaps(spark):
    rows = number_within(spark.range(500).select("id", (F.col("id") % 7 == 0).alias("k")), ["k"], [F.col("id")], "n").collect()
    for k in (True, False):
        own = sorted(r["n"] for r in rows if r["k"] == k)
        assert own == list(range(len(own)))


# --- op9


def plain_components(docs, percent):
    sets = {}
    for doc_id, text in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOW))
        sets[doc_id] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    parent = {d: d for d in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    names = sorted(sets)
    for i, a in enumerate(names):
        for b in names[:i]:
            small, large = sorted((len(sets[a]), len(sets[b])))
            if small and 100 * small >= percent * large:
                k = len(sets[a] & sets[b])
                if 100 * k >= percent * (small + large - k):
                    x, y = root(a), root(b)
                    parent[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), root(d)) for d in sets}


def near_copies(seed, n):
    """Families of texts whose members differ by a few words, so that many pairs lie about the threshold."""
    rng, out = random.Random(seed), []
    for family in range(4):
        base = [f"w{rng.randrange(10**6)}" for _ in range(120)]
        for k in range(n):
            text = list(base)
            for _ in range(rng.randrange(5)):
                text[rng.randrange(len(text))] = f"x{rng.randrange(10**6)}"
            out.append((len(out), " ".join(text)))
    return out


@pytest.mark.parametrize("percent", [85, 80])
def test_components(spark, percent):
    docs = near_copies(percent, 40)
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.link_components(df, percent).collect()}
    want = plain_components(docs, percent)
    assert got == want and 4 < len({c for _, c in want.values()}) < len(docs)
    kept = {r["doc_id"] for r in minhash.keep_one(df, percent).collect()}
    assert kept == {c for _, c in want.values()}


def test_components_of_edges(spark, edge_docs, no_docs):
    got = {(r["doc_id"], r["n_shingles"], r["component_id"]) for r in minhash.link_components(edge_docs).collect()}
    assert {(2, 0, 2), (3, 0, 3), (4, 0, 4), (5, 1, 5), (6, 1, 6)} <= got
    assert {c for d, _, c in got if d in (1, 7)} == {1} and minhash.link_components(edge_docs).count() == edge_docs.count()
    kept = [r["doc_id"] for r in minhash.keep_one(edge_docs).collect()]
    assert kept.count(1) == 1 and 7 not in kept and {2, 3, 4, 5, 6, 8, None} <= set(kept)
    assert minhash.link_components(no_docs).count() == 0 and minhash.keep_one(no_docs).columns == no_docs.columns


def alike_but_apart(n, seed=3):
    """n texts made from one by so many edits that none is linked with it, nor with another."""
    rng = random.Random(seed)
    base = [f"w{rng.randrange(10**6)}" for _ in range(300)]
    out = []
    for k in range(n):
        words = list(base)
        for at in rng.sample(range(10, 290), 9 + k % 4):
            words[at] = f"e{rng.randrange(10**9)}"
        out.append((k, " ".join(words)))
    return out


def test_near_copies_that_are_not_linked_cost_no_square(spark):
    def met(n):
        df = spark.createDataFrame(alike_but_apart(n), "doc_id long, text string")
        sets = minhash.full_sets(minhash.signatures(df).join(df, "doc_id"))
        return minhash.prefix_pairs(sets.withColumn("root", F.col("node")), 85).count(), {r["component_id"] for r in minhash.link_components(df).collect()}

    (few, small), (more, large) = met(150), met(300)
    assert len(small) == 150 and len(large) == 300
    assert more <= 2 * few + 30


def test_keep_one_takes_any_column_names(spark):
    rows = [(1, "a b c d e f g", 1), (1, "a b c d e f g", 1), (1, "other words that are not linked", 2), (2, "a b c d e f g", 3), (3, None, 4), (None, "x", 5)]
    names = ["_id", "_first", "_words", "row", "node", "root", "text_hash", "words", "nth", "others", "a.b"]
    df = spark.createDataFrame(rows, "doc_id long, text string, n int").select("*", *[F.col("n").alias(x) for x in names])
    got = minhash.keep_one(df)
    assert got.columns == df.columns
    assert sorted(tuple(r)[2:] for r in got.collect()) == [(n,) * (1 + len(names)) for n in (1, 2, 4, 5)]


def test_connected_components(spark):
    rng = random.Random(2)
    edges = [(k, k + 1) for k in range(40)] + [(100 + rng.randrange(50), 100 + rng.randrange(50)) for _ in range(40)]
    parent = {x: x for e in edges for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        a, b = root(a), root(b)
        parent[max(a, b)] = min(a, b)
    loops = {a for a, b in edges if a == b}
    got = {r["node"]: r["root"] for r in minhash.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert {x: root(x) for x in parent if x in got} == got and set(parent) - set(got) <= loops


# --- the pipeline


def test_pipeline(spark, data, no_docs):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    given, at = docs.columns, docs
    for name, stage in corpus_pipeline.STAGES[:2]:
        after = stage(spark, at, data).cache()
        assert after.columns == given and 0 < after.count() <= at.count()
        assert after.join(at, "doc_id", "left_anti").count() == 0
        if name == "minhash_near_dedup":
            want = plain_components([(r["doc_id"], r["text"]) for r in at.collect()], 80)
            assert {r["doc_id"] for r in after.collect()} == {c for _, c in want.values()}
        at = after
    rows = corpus_pipeline.run(spark, data).collect()
    fill = Counter()
    for r in rows:
        fill[r["sequence_id"]] += r["length"]
    assert rows and max(fill.values()) <= 1_024 and sum(fill.values()) > 0.95 * 1_024 * len(fill)
    assert {r["doc_id"] for r in rows} <= {r["doc_id"] for r in at.collect()}


def plain_mix(docs, key):
    """Copies of whole (doc_id, text, source) documents, each source's queue served until its virtual time reaches the level."""
    size = {d: len(re.findall(mixing.WORD, text or "")) for d, text, _ in docs}
    of = {d: s for d, _, s in docs}
    total = Counter()
    for d, n in size.items():
        total[of[d]] += n
    target = plain_targets(total)
    order = sorted(total, key=lambda s: (s is None, s or ""))
    copies = Counter()
    for k, s in enumerate(order):
        weight, at = (3, 1, 2)[k % 3], 0
        for lap in range(2):
            for d in sorted((d for d in size if of[d] == s), key=lambda d: (key[d], d)):
                copies[d] += (at + size[d] / 2) / weight <= target[s] / weight + 1e-9 if size[d] else lap == 0
                at += size[d]
    return copies


def test_pipeline_equals_plain_stages(spark, data, tmp_path):
    """All rows of run() against its four stages written plainly, on the table and planted near copies, toxic and empty texts."""
    from test_text_operators import naive_best_fit, plain_toxicity

    from seqmend.llm import packing, toxicity

    given = spark.read.parquet(f"{data}/documents.parquet")
    source = [r["source"] for r in given.select("source").distinct().orderBy("source").collect()] + [None]
    planted = [(10**6 + k, text, source[k % len(source)]) for k, text in near_copies(3, 12)]
    planted += [(2 * 10**6 + k, f"you idiot number {k}, a pathetic moron and a loser", source[0]) for k in range(4)]
    planted += [(3 * 10**6, "", source[0]), (3 * 10**6 + 1, None, None), (3 * 10**6 + 2, " \n ", source[-1]), (3 * 10**6 + 3, "long " * 5_000 + "end", source[0])]
    more = spark.createDataFrame(planted, "doc_id long, text string, source string").select(*[F.col(c).cast(t) if c in ("doc_id", "text", "source") else F.lit(None).cast(t).alias(c) for c, t in given.dtypes])
    given.union(more).coalesce(3).write.parquet(f"{tmp_path}/documents.parquet")
    labels = spark.read.parquet(f"{data}/labels.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    lexicon = toxicity.fit(docs, labels)
    rows = [(r["doc_id"], r["text"], r["source"]) for r in docs.collect()]
    clean = [r for r in rows if plain_toxicity(r[1], lexicon) < toxicity.THRESHOLD]
    groups = plain_components([r[:2] for r in clean], 80)
    single = [r for r in clean if groups[r[0]][1] == r[0]]
    key = {r["doc_id"]: r["k"] for r in docs.select("doc_id", F.xxhash64(F.lit(0), "doc_id").alias("k")).collect()}
    copies = plain_mix(single, key)
    assert len(rows) - len(clean) >= 4 and len(single) < len(clean) and set(copies.values()) == {0, 1, 2}

    encoder = packing.Encoder(packing.tokenizer_file(), packing.tokenizer_file(packing.RANKS))
    want = Counter()
    for doc_id, text, _ in single:
        ids = encoder.tokenizer.encode(text or "", add_special_tokens=False).ids
        for k, (start, length) in enumerate(packing.cut(len(ids) + 1, 1_024)):
            want[doc_id, k, start, length] += copies[doc_id]
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"]) for r in got) == +want
    fill = Counter()
    for r in got:
        fill[r["sequence_id"]] += r["length"]
    lengths = [length for (_, _, _, length), n in want.items() for _ in range(n)]
    assert sorted(1_024 - n for n in fill.values()) == naive_best_fit(lengths, 1_024)
