import pytest

from seqmend.functions.automaton import compile_pattern, enumerate_language
from seqmend.functions.pattern import PatternSyntaxError, parse_pattern, size, unrolled
from seqmend.sources.records import PATTERNS, SYNTHETIC, automaton

# Fixed value: the third synthetic pattern as given, with parentheses left open.
UNBALANCED = "((ab)|c)*((def)|(gh))*((ijk)*((lmn)*((opq)*((rst)|(uvw)|(xyz))*"


@pytest.mark.parametrize("pattern,edges,shortest", [("b(ab)*", 4, 1), ("ab(c|d)e*fg", 11, 5), *((SYNTHETIC[k], e, n) for k, (e, n) in {1: (68, 4), 2: (79, 3), 3: (86, 0), 4: (96, 4)}.items())])
def test_sizes(pattern, edges, shortest):
    a = compile_pattern(pattern)
    assert (len(a.edges), a.shortest) == (edges, shortest)


def test_depths_and_guards():
    assert sorted(compile_pattern("ab(c|d)e*fg").edge_depth) == [1, 2, 3, 3, 4, 4, 4, 4, 5, 5, 5]
    assert [automaton(f"synthetic_{k}").max_tail_depth for k in (1, 2, 3, 4)] == [8, 8, 3, 5]
    assert len(compile_pattern(r"A P S Y D T Z \[ (O : V ;)* \]", "token").edges) == 15


@pytest.mark.parametrize("text", [UNBALANCED, "a)", "*a", "(?=a)", "[^a]", "[]", r"\w", "a{2", "a{3,2}", "[z-a]", "a\\"])
def test_syntax_errors(text):
    with pytest.raises(PatternSyntaxError):
        parse_pattern(text)


def test_modes_and_extensions():
    assert compile_pattern("a.b", "token").matches("ab")
    assert compile_pattern("<UP> . <DOWN>", "token", {"UP": "u", "DOWN": "d"}).matches("ud")
    a = compile_pattern(r"[a-c]{2,3}\d+x?")
    assert a.matches("ab12x") and a.matches("abc1") and not a.matches("a1") and not a.matches("abca1")
    assert compile_pattern("a.b").matches("a\nb")
    assert size(unrolled(parse_pattern("ab*c"), 3)) == 6
    with pytest.raises(PatternSyntaxError):
        parse_pattern("<X>", "token")


def test_words_match_and_prefixes_are_connected():
    for pattern in ("b(ab)*", "(ab)*", "((a*b)*c)*", "a(bc)*d"):
        a = compile_pattern(pattern)
        words = enumerate_language(a, 6)
        assert words and all(a.matches(w) for w in words)
        # all but the last item of a word leads to a state from which a final edge leaves
        for w in filter(None, words):
            now = {0}
            for c in w[:-1]:
                now = {q for p in now for q in a.succs[p] if a.accepts(q, c)}
            assert any(q in a.finals and a.accepts(q, w[-1]) for p in now for q in a.succs[p])


def test_all_carriers_compile():
    assert all(automaton(n).finals for n in PATTERNS)
