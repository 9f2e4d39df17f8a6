import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from seqmend.functions.automaton import INFINITE, compile_pattern, enumerate_language
from seqmend.operators.baselines import item_distance
from seqmend.operators.kernels import KEEP, OPS, BatchRepair, edge_costs, edge_distance
from seqmend.streaming.repair import next_row

PATTERNS = ["b(ab)*", "ab(c|d)e*fg", "abcdex*", "(ab)*", "A(xy)*Bz", "(a|bc)*d?", "((a*b)*c)*", "a(bc)*d", "ab*c", "(a|b)(c|d)*"]


def repaired(pattern, text, pruned=False):
    repair = BatchRepair(compile_pattern(pattern))
    cost, scripts = repair.repairs([text], pruned)
    return int(cost[0]), repair.apply(text, scripts[0]), "".join(OPS[o] for o, _, _ in scripts[0])


def test_first_example():
    assert edge_costs("bba", compile_pattern("b(ab)*")) == [[0, 1, 2, 4, 3], [1, 0, 1, 3, 2], [2, 1, 1, 2, 1], [3, 2, 1, 1, 2]]
    assert repaired("b(ab)*", "bba")[0] == 2


def test_second_example():
    repair = BatchRepair(compile_pattern(r"A P S Y D T Z \[ (O : V ;)* \]", "token"))
    text = "AESYDTZ[O:V;O:F;]"
    cost, scripts = repair.repairs([text])
    assert cost[0] == 2 and "".join(OPS[o] for o, _, _ in scripts[0]) == "NS" + "N" * 12 + "SNN"
    assert repair.apply(text, scripts[0]) == "APSYDTZ[O:V;O:V;]"
    cost, scripts = repair.repairs(["ASYDTZ[]"])
    assert "".join(OPS[o] for o, _, _ in scripts[0]).startswith("NI") and cost[0] == 1


def test_third_example():
    a = compile_pattern("ab(c|d)e*fg")
    assert edge_distance("bxelg", a) == edge_distance("bxelg", a, True) == 3
    assert sorted(edge_costs("bxelg", a)[-1]) == sorted([5, 5, 5, 5, 5, 4, 5, 4, 5, 4, 4, 3])
    assert [sum(d > i + 1 for d in a.edge_depth) for i in range(1, 6)] == [9, 7, 3, 0, 0]


@pytest.mark.parametrize("pattern,text,cost,word", [("A(xy)*Bz", "xyBz", 1, "AxyBz"), ("A(xy)*Bz", "Axyz", 1, "AxyBz"), ("a(bc)*d", "abcbd", 1, "abcd"), ("ab*c", "abbc", 0, "abbc"), ("abbbb*c", "abbc", 1, "abbbc"), ("(ab)*", "zz", 2, ""), ("abcdex*", "", 5, "abcde")])
def test_small_examples(pattern, text, cost, word):
    assert repaired(pattern, text)[:2] == (cost, word)


def test_pruning_is_not_always_optimal():
    assert repaired("abcdex*", "exxxxxx")[0] == 4 and repaired("abcdex*", "exxxxxx", True)[0] == 5


@pytest.mark.parametrize("pattern", PATTERNS)
def test_against_brute_force(pattern):
    rng, a = random.Random(pattern), compile_pattern(pattern)
    repair, words = BatchRepair(a, cells=2_000), enumerate_language(a, 9)
    texts = ["".join(rng.choice("abcdefxyzABg") for _ in range(rng.randint(0, 6))) for _ in range(50)]
    for pruned in (False, True):
        cost, scripts = repair.repairs(texts, pruned)
        assert cost.tolist() == repair.distances(texts, pruned).tolist() == [edge_distance(t, a, pruned) for t in texts]
        for t, c, s in zip(texts, cost, scripts):
            word = repair.apply(t, s)
            assert a.matches(word) and sum(o != KEEP for o, _, _ in s) == c
            if not pruned:
                assert c == min(item_distance(t, w) for w in words) == item_distance(t, word)


@settings(max_examples=60, deadline=None)
@given(st.sampled_from(PATTERNS), st.text("abcdxyz", max_size=9))
def test_invariants(pattern, text):
    a = compile_pattern(pattern)
    rows = edge_costs(text, a)
    assert rows[0] == [0, *a.edge_depth] and [r[0] for r in rows] == list(range(len(text) + 1))
    assert all(abs(x - y) <= 1 for r, q in zip(rows, rows[1:]) for x, y in zip(r, q))
    cost = edge_distance(text, a)
    assert (cost == 0) == a.matches(text) and cost <= len(text) + a.shortest
    assert edge_distance(text, a, True) >= cost
    row = list(a.depth)
    for c in text:
        row = next_row(row, c, a)
    assert min(row[f] for f in a.finals) == cost


def test_batches_do_not_matter_and_costs_are_bounded():
    rng, a = random.Random(3), compile_pattern(PATTERNS[1])
    texts = ["".join(rng.choice("abcdefg") for _ in range(rng.randint(0, 30))) for _ in range(80)]
    whole = BatchRepair(a).repairs(texts)
    single = [BatchRepair(a).repairs([t]) for t in texts]
    assert whole[0].tolist() == [int(c[0]) for c, _ in single] and whole[1] == [s[0] for _, s in single]
    bounded, scripts = BatchRepair(a).repairs(texts, max_cost=3)
    assert [c if c <= 3 else INFINITE for c in whole[0]] == bounded.tolist()
    assert all((s is None) == (c == INFINITE) for c, s in zip(bounded, scripts))


def test_very_long_strings():
    """Costs and lengths beyond 16 bits: right costs, and scripts that give the word."""
    repair = BatchRepair(compile_pattern("a(bc)*d"))
    conforming = "a" + "bc" * 20_000 + "d"
    assert repair.distances([conforming, "z" * 20_000, "abcd", "a" * 40_000]).tolist() == [0, 20_000, 0, 39_999]
    cost, scripts = repair.repairs([conforming, "z" * 20_000])
    assert cost.tolist() == [0, 20_000] and repair.apply(conforming, scripts[0]) == conforming
    assert repair.automaton.matches(repair.apply("z" * 20_000, scripts[1]))
    assert repair.distances([conforming, "z" * 20_000], True).tolist() == [0, 20_000]


def test_very_long_strings_native(spark):
    from seqmend.operators.structural import pattern_distance

    a = compile_pattern("a(bc)*d")
    df = spark.createDataFrame([(0, "a" + "bc" * 20_000 + "d"), (1, "z" * 40_000), (2, "cb" * 10_000)], "id int, s string")
    rows = df.select("id", pattern_distance("s", a).alias("x"), pattern_distance("s", a, kernel="native").alias("y")).collect()
    assert all(r["x"] == r["y"] for r in rows) and {r["id"]: r["x"] for r in rows}[0] == 0


@pytest.mark.parametrize("pattern", PATTERNS + ["((ab)*(cd)*)*e?", "(a(b(c)*)*)*d", "((ij)*kl)*m*(nop)*"])
def test_one_pass_of_insertions_is_enough(pattern):
    from seqmend.operators.kernels import insertion_order

    a = compile_pattern(pattern)
    moves = insertion_order({s: tuple(ps) for s, ps in enumerate(a.preds) if ps}, a.states)
    for p in range(a.states):
        cost = [0 if s == p else INFINITE for s in range(a.states)]
        for x, y in moves:
            cost[y] = min(cost[y], cost[x] + 1)
        assert cost == a.gap[p]
    assert len(set(moves)) <= len(a.edges)
