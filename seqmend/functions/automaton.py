"""Position automata: one state for every symbol of a pattern, no empty moves.

State 0 is the start. All moves into a state read the same symbol, so costs can be kept by
state; the moves themselves are the columns of the edge-level form.
"""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .pattern import Choice, Repeat, Symbol, parse_pattern, to_regex

#: Above the cost of any string; one more edit still fits 32 bits.
INFINITE = 1 << 30


@dataclass(frozen=True)
class Automaton:
    symbols: tuple[Symbol | None, ...]
    edges: tuple[tuple[int, int], ...]
    finals: tuple[int, ...]
    regex: str

    @cached_property
    def states(self) -> int:
        return len(self.symbols)

    @cached_property
    def preds(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in self.symbols]
        for p, q in self.edges:
            out[q].append(p)
        return [sorted(x) for x in out]

    @cached_property
    def succs(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in self.symbols]
        for p, q in self.edges:
            out[p].append(q)
        return [sorted(x) for x in out]

    def _distances(self, start: int) -> list[int]:
        gap, todo = [INFINITE] * self.states, deque([start])
        gap[start] = 0
        while todo:
            p = todo.popleft()
            for q in self.succs[p]:
                if gap[q] == INFINITE:
                    gap[q] = gap[p] + 1
                    todo.append(q)
        return gap

    @cached_property
    def depth(self) -> list[int]:
        """Fewest symbols that lead to each state."""
        return self._distances(0)

    @cached_property
    def gap(self) -> list[list[int]]:
        """Fewest insertions from state to state."""
        return [self._distances(p) for p in range(self.states)]

    @cached_property
    def edge_depth(self) -> list[int]:
        """Length of the shortest accepted beginning that ends with each edge."""
        return [1 + self.depth[p] for p, _ in self.edges]

    @cached_property
    def max_tail_depth(self) -> int:
        return max((d for (_, q), d in zip(self.edges, self.edge_depth) if q in self.finals), default=0)

    @cached_property
    def shortest(self) -> int:
        return min((self.depth[q] for q in self.finals), default=INFINITE)

    @cached_property
    def exit(self) -> list[int]:
        """Fewest symbols from each state to the end of a word."""
        return [min((g[q] for q in self.finals), default=INFINITE) for g in self.gap]

    @cached_property
    def alphabet(self) -> list[str]:
        return sorted({c for s in self.symbols if s and s.accepts for c in s.accepts})

    @cached_property
    def plans(self) -> dict[int, tuple]:
        """What a kernel works out once for the automaton; it travels with it."""
        return {}

    def accepts(self, state: int, letter: str) -> bool:
        own = self.symbols[state].accepts
        return own is None or letter in own

    def matches(self, text) -> bool:
        now = {0}
        for letter in text:
            now = {q for p in now for q in self.succs[p] if self.accepts(q, letter)}
        return bool(now & set(self.finals))


def build_automaton(tree) -> Automaton:
    symbols: list[Symbol | None] = [None]
    edges: set[tuple[int, int]] = set()

    def walk(node) -> tuple[bool, list[int], list[int]]:
        """Nullable, first states, last states."""
        if isinstance(node, Symbol):
            symbols.append(node)
            return False, [len(symbols) - 1], [len(symbols) - 1]
        if isinstance(node, Repeat):
            _, first, last = walk(node.part)
            edges.update((p, q) for p in last for q in first)
            return True, first, last
        parts = [walk(p) for p in node.parts]
        if isinstance(node, Choice):
            return any(p[0] for p in parts), [s for p in parts for s in p[1]], [s for p in parts for s in p[2]]
        nullable, first, last = True, [], []
        for empty, begin, end in parts:
            edges.update((p, q) for p in last for q in begin)
            first = first + begin if nullable else first
            last = last + end if empty else end
            nullable = nullable and empty
        return nullable, first, last

    nullable, first, last = walk(tree)
    edges.update((0, q) for q in first)
    return Automaton(tuple(symbols), tuple(sorted(edges, key=lambda e: (e[1], e[0]))), tuple(sorted({*last, *([0] if nullable else [])})), to_regex(tree))


def compile_pattern(text: str, mode: str = "char", names: dict[str, str] | None = None) -> Automaton:
    return build_automaton(parse_pattern(text, mode, names))


def conforms(col: Column | str, automaton: Automaton) -> Column:
    """Whether a string matches, in the JVM; null for null."""
    return (F.col(col) if isinstance(col, str) else col).rlike(f"^(?:{automaton.regex})\\z")


def automaton_table(spark: SparkSession, automaton: Automaton) -> DataFrame:
    rows = [(k, p, q, automaton.symbols[q].emit, d, p == 0, q in automaton.finals) for k, ((p, q), d) in enumerate(zip(automaton.edges, automaton.edge_depth))]
    return spark.createDataFrame(rows, "edge int, src int, dst int, sym string, dis int, is_first boolean, is_last boolean")


def enumerate_language(automaton: Automaton, longest: int) -> list[str]:
    """All words up to a length, by their emitted letters: for tests and tiny oracles only."""
    words, now = {""} if 0 in automaton.finals else set(), {(0, "")}
    for _ in range(longest):
        now = {(q, w + c) for p, w in now for q in automaton.succs[p] for c in sorted(automaton.symbols[q].accepts)}
        words |= {w for q, w in now if q in automaton.finals}
    return sorted(words, key=lambda w: (len(w), w))
