"""Distances and edit scripts from strings to an automaton.

``edge_costs`` is the plain form, one string at a time with a cost for every edge: the
reference of the tests and of ``explain_matrix``. ``BatchRepair`` is the one that runs: costs
by state, a batch of strings at once, each state a contiguous row of the batch. Insertions are
relaxed in an order in which one pass is enough (``insertion_order``). Strings are sorted by
length, so those that have ended are cut off by a slice. The pruned form works on fewer states
in the first rows: those that so few items and insertions can reach. Costs take 8 bits where a
batch's longest string allows it, else 16 or 32. Both restore the cheapest word and its script
from the costs alone, which tell at every step which move gave them.

Order of ties: keep, substitute, delete, insert; then the smaller predecessor; then the
smaller final state.
"""

from __future__ import annotations

from dataclasses import dataclass
from heapq import heapify, heappop, heappush
from time import perf_counter

import numpy as np

from ..functions.automaton import INFINITE, Automaton

KEEP, SUBSTITUTE, DELETE, INSERT = 0, 1, 2, 3
OPS = "NSDI"


def edge_costs(text, automaton: Automaton, pruned: bool = False) -> list[list[int]]:
    """Rows of costs, the virtual start first and then one cost per edge; insertions relaxed cheapest first."""
    edges, depth = automaton.edges, automaton.edge_depth
    into = [[k for k, (_, q) in enumerate(edges) if q == p] for p, _ in edges]
    after = [[k for k, (p, _) in enumerate(edges) if p == q] for _, q in edges]
    row = [0] + [d if not pruned or d <= 1 else INFINITE for d in depth]
    rows = [row]
    for i, letter in enumerate(text, 1):
        last, row = row, [i] + [INFINITE] * len(edges)
        open_edges = [k for k in range(len(edges)) if not pruned or depth[k] <= i + 1]
        for k in open_edges:
            p, q = edges[k]
            before = min([last[1 + j] for j in into[k]] + ([last[0]] if p == 0 else []))
            row[1 + k] = min(before + (not automaton.accepts(q, letter)), last[1 + k] + 1, INFINITE)
        for k in open_edges:
            if edges[k][0] == 0:
                row[1 + k] = min(row[1 + k], row[0] + 1)
        heap, allowed = [(row[1 + k], k) for k in open_edges], set(open_edges)
        heapify(heap)
        while heap:
            cost, k = heappop(heap)
            if cost > row[1 + k]:
                continue
            for j in after[k]:
                if j in allowed and cost + 1 < row[1 + j]:
                    row[1 + j] = cost + 1
                    heappush(heap, (cost + 1, j))
        rows.append(row)
    return rows


def edge_distance(text, automaton: Automaton, pruned: bool = False) -> int:
    if pruned and len(text) < automaton.max_tail_depth:
        pruned = False
    row = edge_costs(text, automaton, pruned)[-1]
    ends = [row[1 + k] for k, (_, q) in enumerate(automaton.edges) if q in automaton.finals]
    return min(ends + ([row[0]] if 0 in automaton.finals else []), default=INFINITE)


def gathered(values: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """values[s : s + n] for every start and length, end to end."""
    total = int(lengths.sum())
    return values[np.repeat(starts - (np.cumsum(lengths) - lengths), lengths) + np.arange(total)]


def insertion_order(into: dict[int, tuple[int, ...]], states: int) -> list[tuple[int, int]]:
    """Moves (p, s) in an order in which one pass of cost[s] = min(cost[s], cost[p] + 1) leaves nothing to relax.

    Forwards through the pattern; at the end of a closure back to its beginning and forwards
    through it once more. Costs that start from a single state show whether a pass was enough,
    for a pass is linear over minimum and plus; so they also tell which moves
    it can do without; with more than 200 of them that is not tried.
    """
    steps: list[tuple[int, int]] = []
    for s in sorted(into):
        steps += [(p, s) for p in into[s] if p < s]
        for t in sorted((t for t in into if t < s and s in into[t]), reverse=True):
            steps += [(s, t), *((p, q) for q in sorted(into) if t < q <= s for p in into[q] if t <= p < q)]

    def passed(moves, cost):
        cost = cost.copy()
        for p, s in moves:
            np.minimum(cost[s], cost[p] + 1, out=cost[s])
        return cost

    alone = np.full((states, states), states + 1, np.int32)
    np.fill_diagonal(alone, 0)
    closed = passed(steps, alone)
    whole = [(p, s) for s in into for p in into[s] if p != s]
    while not np.array_equal(more := passed(whole, closed), closed):
        steps, closed = steps + whole, more
    for k in reversed(range(len(steps))) if len(steps) <= 200 else ():
        fewer = steps[:k] + steps[k + 1 :]
        if np.array_equal(passed(fewer, alone), closed):
            steps = fewer
    return steps


def plan(automaton: Automaton, limit: int) -> tuple:
    """Of the states at a depth of up to ``limit``: predecessors, the distinct lists of several of them, the order of insertions, and the states without any. Kept with the automaton."""
    if limit in automaton.plans:
        return automaton.plans[limit]
    depth, states = automaton.depth, range(1, automaton.states)
    into = {s: ps for s in states if (ps := tuple(p for p in automaton.preds[s] if depth[p] <= limit))}
    moves, fresh = [], set()
    for p, s in insertion_order(into, automaton.states):
        moves.append((p, s, p not in fresh))  # whether cost[p] + 1 has to be worked out anew
        fresh = (fresh | {p}) - {s}
    automaton.plans[limit] = into, sorted({ps for ps in into.values() if len(ps) > 1}), moves, [s for s in states if s not in into]
    return automaton.plans[limit]


@dataclass
class Scripts:
    """Edit scripts end to end: operation, position and state of each step; a string without a repair has none."""

    op: np.ndarray
    at: np.ndarray
    to: np.ndarray
    lengths: np.ndarray
    missing: np.ndarray

    @staticmethod
    def joined(parts: list[Scripts], order: np.ndarray) -> Scripts:
        """The scripts of all parts, script k of them going to place order[k]."""
        if not parts:
            none = np.zeros(0, np.int64)
            return Scripts(none.astype(np.int8), none, none, none, none.astype(bool))
        op, at, to, lengths, missing = (np.concatenate([getattr(p, f) for p in parts]) for f in ("op", "at", "to", "lengths", "missing"))
        back, starts = np.argsort(order), np.cumsum(lengths) - lengths
        return Scripts(*(gathered(x, starts[back], lengths[back]) for x in (op, at, to)), lengths[back], missing[back])

    @property
    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.lengths)), self.lengths)

    def tuples(self) -> list:
        """Each script as a list of (op, position, state); None without a repair."""
        steps, ends = list(zip(self.op.tolist(), self.at.tolist(), self.to.tolist())), np.cumsum(self.lengths).tolist()
        return [None if m else steps[e - n : e] for e, n, m in zip(ends, self.lengths.tolist(), self.missing.tolist())]


class BatchRepair:
    """Repair batches of strings; ``cells`` bounds the costs held at once, three bytes to each."""

    def __init__(self, automaton: Automaton, cells: int = 12_000_000):
        self.automaton, self.most = automaton, cells
        self.letters = {c: k for k, c in enumerate(automaton.alphabet)}
        q, m = automaton.states, len(self.letters)
        accepts = np.zeros((q, m + 1), bool)
        for s in range(1, q):
            own = automaton.symbols[s].accepts
            accepts[s] = True if own is None else [c in own for c in automaton.alphabet] + [False]
        # states that accept the same letters share a row of misses, states with the same predecessors a row of bests
        self.misses, self.kind = np.unique(~accepts, axis=0, return_inverse=True)
        self.kind = self.kind.reshape(-1)
        self.depth = np.array(automaton.depth, np.int32)
        self.emit = ["", *(s.emit for s in automaton.symbols[1:])]
        highest = max(map(ord, self.letters), default=0)
        self.by_point = np.full(highest + 2, m, np.int16)
        for c, k in self.letters.items():
            self.by_point[ord(c)] = k
        self.deepest = max((d for d in automaton.depth if d < INFINITE), default=0)
        # a state of one letter tells a miss by comparison, without a look-up
        self.only = [int(np.flatnonzero(~row)[0]) if (~row).sum() == 1 else None for row in self.misses]
        degree = [len(ps) for ps in automaton.preds]
        self.degree = np.array(degree, np.int64)
        self.before = np.array([ps + [0] * (max(degree) - len(ps)) for ps in automaton.preds], np.int64)
        self.walk_s = 0.0  # seconds spent in restoration

    def codes(self, texts: list) -> np.ndarray:
        """Items of texts, one column per text; the last code is for what no state knows."""
        length = np.array([len(t) for t in texts], np.int64)
        points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        out = np.full((int(length.max(initial=0)), len(texts)), len(self.letters), np.int16)
        place = np.arange(len(points)) - np.repeat(np.cumsum(length) - length, length)
        out[place, np.repeat(np.arange(len(texts)), length)] = self.by_point[np.minimum(points, len(self.by_point) - 1)]
        return out

    def distances(self, texts: list, pruned: bool = False, max_cost: int | None = None) -> np.ndarray:
        return self._in_groups(texts, pruned, max_cost, False)[0]

    def scripts(self, texts: list, pruned: bool = False, max_cost: int | None = None) -> tuple[np.ndarray, Scripts]:
        """Costs (INFINITE: no repair) and scripts."""
        return self._in_groups(texts, pruned, max_cost, True)

    def repairs(self, texts: list, pruned: bool = False, max_cost: int | None = None) -> tuple[np.ndarray, list]:
        """Costs, and scripts as lists of (op, position, state)."""
        cost, found = self.scripts(texts, pruned, max_cost)
        return cost, found.tuples()

    def _in_groups(self, texts, pruned, max_cost, trace):
        cost, parts, placed = np.full(len(texts), INFINITE, np.int32), [], []
        sizes = np.array([len(t) for t in texts], np.int64)
        order = np.argsort(-sizes, kind="stable")
        guarded = sizes[order] >= self.automaton.max_tail_depth if pruned else np.zeros(len(order), bool)
        for group, cut in ((order[guarded], True), (order[~guarded], False)):
            at = 0
            while at < len(group):
                longest = int(sizes[group[at]])
                width = (longest + 1) * self.automaton.states * self._kind(longest)[0]().itemsize if trace else 8 * self.automaton.states
                some = group[at : at + max(1, min(16384, 3 * self.most // width))]
                at += len(some)
                cost[some], found = self._run([texts[k] for k in some], cut, max_cost, trace)
                if trace:
                    parts.append(found)
                    placed.append(some)
        return cost, Scripts.joined(parts, np.concatenate(placed) if placed else np.zeros(0, np.int64)) if trace else None

    def _kind(self, longest: int) -> tuple:
        """Type of the costs of strings up to a length, and what counts as infinite: no cost is above the items and a state's depth."""
        reach = longest + self.deepest + 1
        return next((kind, top) for kind, top in ((np.uint8, 254), (np.int16, 1 << 14), (np.int32, INFINITE)) if reach < top or top == INFINITE)

    def _run(self, texts, pruned, max_cost, trace):
        a, n = self.automaton, len(texts)
        length = np.array([len(t) for t in texts], np.int64)
        codes = self.codes(texts)
        q, finals = a.states, list(a.finals)
        kind, top = self._kind(int(length.max(initial=0)))
        first = np.where(self.depth <= 1, self.depth, top) if pruned else np.minimum(self.depth, top)
        endless = pruned or max(a.depth) >= INFINITE
        costs = np.empty((codes.shape[0] + 1 if trace else 2, q, n), kind)
        costs[0] = first.astype(kind)[:, None]
        ends = np.full(n, INFINITE, np.int32)
        final = np.zeros(n, np.int16)
        alive, misses = n, self.misses.astype(kind)
        more = np.empty((q, n), kind)
        lists = plan(a, self.deepest)[1]
        nearest = np.zeros((codes.shape[0], len(lists), n), np.uint8 if q <= 256 else np.int16) if trace and not pruned else None
        for i in range(codes.shape[0] + 1):
            cost = costs[i if trace else i % 2]
            # strings of exactly i items have ended
            now = int(np.searchsorted(-length, -i, side="left"))
            if now < alive and finals:
                block = cost[finals, now:alive]
                pick = block.argmin(axis=0)
                ends[now:alive] = block[pick, np.arange(alive - now)]
                final[now:alive] = np.array(finals)[pick]
            alive = now
            if not alive:
                break
            into, shared, moves, idle = plan(a, min(i + 1, self.deepest) if pruned else self.deepest)
            last, cost, one = cost[:, :alive], costs[i + 1 if trace else (i + 1) % 2][:, :alive], more[:, :alive]
            letters, miss = codes[i, :alive], [None] * len(misses)
            np.add(last, 1, out=one)
            cost[0] = one[0]
            cost[idle] = top
            bests = {}
            for j, ps in enumerate(shared):
                if nearest is None:
                    best = np.minimum(last[ps[0]], last[ps[1]])
                    for p in ps[2:]:
                        np.minimum(best, last[p], out=best)
                else:  # the smallest predecessor of least cost
                    which, best = nearest[i, j, :alive], last[ps[0]]
                    which[:] = ps[0]
                    for p in ps[1:]:
                        np.copyto(which, p, where=last[p] < best)
                        best = np.minimum(best, last[p])
                bests[ps] = best
            for s, ps in into.items():
                k = self.kind[s]
                if miss[k] is None:
                    miss[k] = misses[k].take(letters) if self.only[k] is None else (letters != self.only[k]).view(np.uint8).astype(kind, copy=False)
                row = cost[s]
                np.add(bests[ps] if len(ps) > 1 else last[ps[0]], miss[k], out=row)
                np.minimum(row, one[s], out=row)
                if endless:
                    np.minimum(row, top, out=row)
            for p, s, anew in moves:
                if anew:
                    np.add(cost[p], 1, out=one[p])
                np.minimum(cost[s], one[p], out=cost[s])
            if max_cost is not None and (cost.min(axis=0) > max_cost).all():
                break
        ends[ends >= top] = INFINITE
        if max_cost is not None:
            ends[ends > max_cost] = INFINITE
        if not trace:
            return ends, None
        began = perf_counter()
        found = self._restored(costs, nearest, codes, length, final, ends)
        self.walk_s += perf_counter() - began
        return ends, found

    def _restored(self, costs, nearest, codes, length, final, ends) -> Scripts:
        """Walk all strings back at once, a step of every string at a time; the costs tell which move led to a cell."""
        q, n = costs.shape[1:]
        flat, letters = costs.reshape(-1), codes.reshape(-1)
        misses, known = self.misses.astype(flat.dtype).reshape(-1), self.misses.shape[1]
        lists = plan(self.automaton, self.deepest)[1]
        listed = np.array([lists.index(tuple(ps)) if tuple(ps) in lists else -1 for ps in self.automaton.preds], np.int64)
        kinds = self.kind * known
        k = np.flatnonzero(ends < INFINITE)
        row, state, cost = length[k], final[k].astype(np.int64), ends[k].astype(flat.dtype)
        steps: list[tuple] = []
        while True:
            live = (row > 0) | (state > 0)
            if not live.all():
                k, row, state, cost = k[live], row[live], state[live], cost[live]
            if not len(k):
                break
            fits = (row > 0) & (state > 0)
            every = fits.all()
            some = slice(None) if every else np.flatnonzero(fits)
            at, line, here = k[some], row[some] - 1, state[some]
            miss = misses.take(kinds.take(here) + letters.take(line * n + at))
            wanted = cost[some] - miss
            if nearest is None:
                p = here.copy()
                left = self._first(flat, line * q, n, at, here, wanted, np.arange(len(at)), p)
            else:
                one = listed.take(here)
                p = self.before[:, 0].take(here)
                several = np.flatnonzero(one >= 0)
                p[several] = nearest.reshape(-1).take((line[several] * len(lists) + one[several]) * n + at[several])
                left = np.flatnonzero(flat.take((line * q + p) * n + at) != wanted)
                p[left] = here[left]
            if every:
                op, before, lost = miss.astype(np.int8), p, left
            else:
                op, before = np.full(len(k), DELETE, np.int8), state.copy()
                op[some], before[some], lost = miss, p, some[left]
            # what no step leads to was deleted, if that costs no more, else inserted
            op[lost] = DELETE
            gone = flat[((row[lost] - 1) * q + state[lost]) * n + k[lost]] == cost[lost] - 1
            new = np.concatenate([lost[~gone], np.flatnonzero(row == 0)])
            op[new] = INSERT
            self._first(flat, row[new] * q, n, k[new], state[new], cost[new] - 1, new, before)
            steps.append((k, op, row, state))
            cost = cost - (op != KEEP)
            row, state = row - (op != INSERT), before
        lengths = np.zeros(n, np.int64)
        for own, *_ in steps:
            lengths[own] += 1
        stop, total = np.cumsum(lengths), int(lengths.sum())
        op, at, to = np.empty(total, np.int8), np.empty(total, np.int64), np.empty(total, np.int64)
        for back, (own, *found) in enumerate(steps, 1):
            place = stop[own] - back
            op[place], at[place], to[place] = found
        return Scripts(op, at, to, lengths, ends >= INFINITE)

    def _first(self, flat, line, n, k, state, wanted, place, before) -> np.ndarray:
        """Put into before[place] the smallest predecessor of a state whose cost on a line is the wanted one; those without one."""
        left, unmet = np.arange(len(k)), np.ones(len(k), bool)
        for j in range(self.before.shape[1]):
            if not len(left):
                break
            p = self.before[state, j]
            hit = flat[(line + p) * n + k] == wanted
            before[place[left[hit]]] = p[hit]
            unmet[left[hit]] = False
            stay = ~hit & (self.degree[state] > j + 1)
            left, line, k, state, wanted = left[stay], line[stay], k[stay], state[stay], wanted[stay]
        return np.flatnonzero(unmet)

    def apply(self, text, script) -> str:
        """The repaired string of a script."""
        return "".join(text[r - 1] if o == KEEP else self.emit[s] for o, r, s in script if o != DELETE)
