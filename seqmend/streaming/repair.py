"""Repair of streams: row by row, per event-time window, and for strings that grow event by event."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.automaton import INFINITE, Automaton
from ..operators.structural import mend_structure


def repair_stream(events: DataFrame, col: str, automaton: Automaton, **options) -> DataFrame:
    """The batch repair as it is: it keeps no state."""
    return mend_structure(events, col, automaton, **options)


def _marked(events: DataFrame, time: str, late: str) -> DataFrame:
    """Watermarks stand on timestamps with a time zone only."""
    return events.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def error_rate(events: DataFrame, time: str, late: str, width: str, slide: str | None = None, wrong: str = "event_type = 'error'") -> DataFrame:
    """Events and errors per window; rows later than ``late`` are dropped once their window has closed."""
    return _marked(events, time, late).groupBy(F.window(time, width, slide or width)).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.expr(wrong)).alias("errors"))


def deduplicated(events: DataFrame, time: str, late: str, keys: list[str]) -> DataFrame:
    return _marked(events, time, late).dropDuplicatesWithinWatermark(keys)


def followed(events: DataFrame, others: DataFrame, key: str, time: str, late: str, within: str) -> DataFrame:
    """Each event beside the others of its key that come at its time or up to ``within`` after it, their columns as later_<c>.

    Both watermarks and the interval bound the state: an event is forgotten once nothing can follow it.
    """
    first = _marked(events, time, late)
    after = _marked(others, time, late).select(*[F.col(c).alias(f"later_{c}") for c in others.columns])
    since = F.col(f"later_{time}").between(F.col(time), F.col(time) + F.expr(f"INTERVAL {within}"))
    return first.join(after, (F.col(key) == F.col(f"later_{key}")) & since)


def next_row(row: list[int], letter: str, automaton: Automaton) -> list[int]:
    """The cost row after one more item: all that the distance of a growing string needs to remember."""
    out = [row[0] + 1]
    for s in range(1, automaton.states):
        before = min((row[p] for p in automaton.preds[s]), default=INFINITE)
        out.append(min(before + (not automaton.accepts(s, letter)), row[s] + 1))
    # insertions, in the order of falling need: as many rounds as there are states at most
    changed = True
    while changed:
        changed = False
        for s in range(1, automaton.states):
            best = min((out[p] for p in automaton.preds[s]), default=INFINITE) + 1
            if best < out[s]:
                out[s], changed = best, True
    return out


def growing_distance(events: DataFrame, key: str, order: list[str], letter: str, automaton: Automaton) -> DataFrame:
    """Per key: items so far and the distance of the string they make. State: one integer per automaton state.

    Items of a micro-batch are taken in ``order``; over batches, in the order of arrival.
    """
    names = [key, *order, letter]

    def step(keys, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, row = (state.get[0], list(state.get[1])) if state.exists else (0, list(automaton.depth))
        rows = pd.concat(list(frames)).sort_values(order)
        for c in rows[letter]:
            row, n = next_row(row, c, automaton), n + 1
        state.update((n, row))
        cost = min((row[f] for f in automaton.finals), default=INFINITE)
        yield pd.DataFrame({key: [keys[0]], "items": [n], "cost": [cost]})

    kind = dict(events.dtypes)[key]
    return events.select(*names).groupBy(key).applyInPandasWithState(step, f"{key} {kind}, items long, cost int", "n long, row array<int>", "update", "NoTimeout")
