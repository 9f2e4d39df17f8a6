"""Strings drawn from a pattern, and damage to strings, both a pure function of the row's key."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.automaton import INFINITE, Automaton
from ..functions.texts import strings

M = 2147483647


def draw(key: Column, place: Column, seed: int) -> Column:
    """A number below 2^31 - 1 from a key, a place and a seed: two rounds that any SQL engine repeats."""
    first = (F.pmod(key.cast("long"), F.lit(M)) * 48271 + place.cast("long") * 16807 + seed) % M
    return (first * 48271 + 12345) % M


def draw_int(key: int, place: int, seed: int) -> int:
    return (((key % M) * 48271 + place * 16807 + seed) % M * 48271 + 12345) % M


def mixed(key: np.ndarray) -> np.ndarray:
    """What ``draws`` needs of keys, worked out once for all places and seeds."""
    return np.mod(key, M) * 48271


def draws(key: np.ndarray, place: np.ndarray | int, seed: int) -> np.ndarray:
    """The numbers of ``draw`` for ``mixed`` keys. The divisor is a power of two less one: halves are added instead, and what is left is below twice the divisor."""
    def rest(x):
        x = (x & M) + (x >> 31)
        return np.minimum(x.view(np.uint64), (x - M).view(np.uint64)).view(np.int64)

    return rest(rest(key + (np.multiply(place, 16807) + seed)) * 48271 + 12345)


def once(value: Column) -> Column:
    """value as it is, but worked out one time: a filter on it is not pushed below, where all draws would be made again."""
    return F.when(F.monotonically_increasing_id() >= 0, value)


def corrupt(df: DataFrame, key: str, col: str, mu: float | Column, types: str = "LRD", alphabet: str = "abcdefghijklmnopqrstuvwxyz", seed: int = 1, out: str = "s_e") -> DataFrame:
    """Add ``out``: col with each place hit with probability mu, a number or a column, by a loss (L), a redundancy (R) or a displacement (D)."""
    if not types or set(types) - set("LRD"):
        raise ValueError("types are letters of LRD")
    k, text, n = F.col(key), F.col(col), len(alphabet)
    bar = F.round(mu * 10000).cast("int") if isinstance(mu, Column) else F.lit(int(round(mu * 10000)))

    def at(p: Column) -> Column:
        own = F.substring(text, p + 1, F.lit(1))
        hit = draw(k, p, seed) % 10000 < bar
        kind = F.substring(F.lit(types), (draw(k, p, seed + 1) % len(types) + 1).cast("int"), F.lit(1))
        pick = draw(k, p, seed + 2)
        known = F.position(own, F.lit(alphabet)) if n else F.lit(0)
        other = F.when(known > 0, (known + pick % max(1, n - 1)) % n).otherwise(pick % n)
        letter = lambda x: F.substring(F.lit(alphabet), (x + 1).cast("int"), F.lit(1))
        last = p == F.length(text)
        changed = F.when(kind == "R", F.concat(letter(pick % n), own)).when(last, own).when(kind == "L", "").otherwise(letter(other))
        return F.when(hit, changed).otherwise(own)

    damaged = F.when(text.isNotNull(), F.array_join(F.transform(F.sequence(F.lit(0), F.length(text)), at), ""))
    return df.withColumn(out, once(damaged))


def corrupt_values(df: DataFrame, key: str, col: str, mu: float, unknown: str = "?#", seed: int = 11, out: str = "value_e") -> DataFrame:
    """Add ``out``: with probability mu one place of col's text gives way to ``unknown``, so that no closed set holds it."""
    k, text = F.col(key), F.col(col)
    place = (draw(k, F.lit(1), seed + 1) % F.greatest(F.length(text), F.lit(1))).cast("int")
    hit = draw(k, F.lit(0), seed) % 10000 < int(round(mu * 10000))
    damaged = F.concat(F.substring(text, F.lit(1), place), F.lit(unknown), F.substring(text, place + 2, F.length(text)))
    return df.withColumn(out, F.when(hit, damaged).otherwise(text))


def damaged_texts(key: np.ndarray, points: np.ndarray, lengths: np.ndarray, mu: float, types: str, alphabet: str, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """What ``corrupt`` makes of texts that lie end to end as code points: code points and lengths."""
    n, letters = len(alphabet), np.array([ord(c) for c in alphabet], np.uint32)
    places = lengths + 1  # one more stands behind the last letter
    starts = np.cumsum(places) - places
    own = np.zeros(int(places.sum()), np.uint32)
    behind = np.zeros(len(own), bool)
    behind[starts + lengths] = True
    own[~behind] = points
    each, place = np.repeat(mixed(key), places), np.arange(len(own)) - np.repeat(starts, places)
    hit = np.flatnonzero(draws(each, place, seed).astype(np.uint32) % np.uint32(10000) < int(round(mu * 10000)))
    k, p, last, old = each[hit], place[hit], behind[hit], own[hit]
    kind = np.array([ord(c) for c in types])[draws(k, p, seed + 1) % len(types)]
    pick = draws(k, p, seed + 2)
    order = np.argsort(letters, kind="stable")
    at = np.minimum(np.searchsorted(letters[order], old), n - 1)
    known = np.where(letters[order][at] == old, order[at] + 1, 0)
    other = np.where(known > 0, known + pick % max(1, n - 1), pick) % n
    twice = kind == ord("R")
    size = (~behind).astype(np.int64)  # letters that each place gives
    size[hit] = np.where(twice, 2 - last, np.where(last | (kind == ord("L")), 0, 1))
    own[hit[twice]] = letters[pick[twice] % n]
    changed = (kind == ord("D")) & ~last
    own[hit[changed]] = letters[other[changed]]
    out = np.repeat(own, size)
    second = twice & ~last
    out[(np.cumsum(size) - 1)[hit[second]]] = old[second]
    return out, np.add.reduceat(size, starts) if len(starts) else size


class Words:
    """Words of a pattern for keys: a walk that heads for an end when it is long enough. All keys of a batch walk together."""

    def __init__(self, automaton: Automaton, mean_length: int, seed: int):
        a, q = automaton, automaton.states
        turns = [[s for s in a.succs[p] if a.gap[s][p] < INFINITE] or a.succs[p] for p in range(q)]
        home = [[min(a.succs[p], key=lambda s: (a.exit[s], s))] if a.succs[p] else [] for p in range(q)]
        self.mean, self.seed, self.states = mean_length, seed, q
        self.final = np.array([s in a.finals for s in range(q)])
        self.stuck = np.array([not w for w in a.succs])
        self.ways, self.degree = self._table([*a.succs, *turns, *home])  # as they come, another turn of a closure, to an end
        self.letters, self.choices = self._table([sorted(map(ord, s.accepts)) if s else [] for s in a.symbols])

    @staticmethod
    def _table(rows: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
        widest = max(map(len, rows))
        return np.array([r + [0] * (widest - len(r)) for r in rows], np.int64), np.array([len(r) for r in rows], np.uint32)

    def of(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Code points end to end, and lengths."""
        key = mixed(key)
        target = self.mean // 2 + draws(key, 0, self.seed) % (self.mean + 1)
        lengths, columns = np.zeros(len(key), np.int64), []
        at, state = np.arange(len(key)), np.zeros(len(key), np.int64)
        while True:
            n = len(columns)
            done = self.final[state] & ((n >= target) | self.stuck[state])
            if done.any():
                lengths[at[done]] = n
                at, state, key, target = at[~done], state[~done], key[~done], target[~done]
            if not len(at):
                break
            row = state + self.states * np.where(n >= target, 2, n * self.states < target * state)
            state = self.ways[row, (draws(key, n + 1, self.seed + 1) // 7).astype(np.uint32) % self.degree.take(row)]
            own = self.letters[state, 0]
            several = np.flatnonzero(self.choices[state] > 1)
            if len(several):
                own[several] = self.letters[state[several], draws(key[several], n + 1, self.seed + 2) // 7 % self.choices[state[several]]]
            columns.append((at, own))
        starts = np.cumsum(lengths) - lengths
        points = np.empty(int(lengths.sum()), np.uint32)
        for n, (at, own) in enumerate(columns):
            points[starts[at] + n] = own
        return points, lengths


def sample_language(df: DataFrame, key: str, automaton: Automaton, mean_length: int = 45, seed: int = 7, out: str = "s_o", damage: tuple[float, str, str, int] | None = None) -> DataFrame:
    """Rows of df with a word of the pattern, of about the wanted length; with ``damage`` (mu, types, alphabet, seed) also s_e, as ``corrupt`` would add it, worked out in the same pass."""
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = Words(automaton, mean_length, seed)
        for batch in batches:
            keys = batch.column(key).cast(pa.int64()).to_numpy(zero_copy_only=False)
            points, lengths = words.of(keys)
            made = [strings(points, lengths)]
            if damage:
                made.append(strings(*damaged_texts(keys, points, lengths, *damage)))
            yield pa.RecordBatch.from_arrays([*batch.columns, *made], [*batch.schema.names, out, "s_e"][: len(batch.schema.names) + len(made)])

    return df.mapInArrow(run, f"{fields}, {out} string" + (", s_e string" if damage else ""))


def hash_order(key: str, seed: int = 3) -> list[Column]:
    return [draw(F.col(key), F.lit(0), seed), F.col(key)]


def take_m(df: DataFrame, key: str, m: int, seed: int = 3) -> DataFrame:
    """m rows by hash order: a bounded sample for an experiment."""
    return df.orderBy(*hash_order(key, seed)).limit(m)


def length_group(col: Column | str, width: int = 5) -> Column:
    return (F.floor(F.length(col) / width) * width).cast("int")
