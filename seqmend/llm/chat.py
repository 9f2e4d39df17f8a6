"""Chat formatting from an event log.

A conversation is a log of events, ordered by turn and sequence and folded into messages.
``open`` begins a message with a text, ``delta`` appends to it, ``edit`` replaces it,
``regenerate`` empties it to be streamed anew and voids what later turns said before it.
Messages are rendered by a template that marks turns; control strings inside a text are
escaped so that they can be told from the template's and restored.

A conversation may hold a third of all events, so it is not the unit of work. A turn of
``open`` events alone is rendered where it lies, without a shuffle; the events of a turn
with others are dealt by conversation and turn and sorted, and a task that streams
through them holds one message at a time. Only the digests of a conversation need its
segments in order: they are hashed one by one, and memory is bounded by a batch of them.

Nulls: a null text is empty, a null role is the empty role, null turns and sequences come
first, a null conversation is one of its own. Rows with the same turn stay separate
messages, in the order of sequence, role and text. An empty table gives no conversations.
Events may have any other columns; they are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

START, HEAD, END = "<|turn|>", "<|text|>", "<|end|>"
# Control strings of chat templates in use.
CONTROLS = (START, HEAD, END, "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<|im_end|>", "<|endoftext|>", "<|system|>", "<|user|>", "<|assistant|>")
LEARNED = ("assistant",)
EVENTS = "conv_id long, turn long, role string, seq long, kind string, text string"
SEGMENTS = "conv_id long, turn long, n long, seq long, role string, segment string, loss_start long, loss_end long"

#: A control string with any number of tildes after its first character; escaping adds one, restoring takes one away.
_ESCAPABLE = re.compile("|".join(f"({re.escape(c[0])})(~*)({re.escape(c[1:])})" for c in sorted(CONTROLS, key=len, reverse=True)))


def _parts(m: re.Match) -> tuple[str, str, str]:
    k = m.lastindex
    return m[k - 2], m[k - 1], m[k]


def escape(text: str) -> str:
    return _ESCAPABLE.sub(lambda m: "{}~{}{}".format(*_parts(m)), text) if "<" in text or "[" in text else text


def unescape(text: str) -> str:
    def less(m: re.Match) -> str:
        first, tildes, rest = _parts(m)
        return first + tildes[1:] + rest

    return _ESCAPABLE.sub(less, text) if "~" in text else text


def render(role: str, text: str, learned: tuple[str, ...] = LEARNED) -> tuple[str, int, int]:
    """A turn's segment and the span in it that the loss covers; an empty span if none."""
    head = f"{START}{escape(role)}{HEAD}"
    body = escape(text)
    end = len(head) + len(body) if role in learned else len(head)
    return f"{head}{body}{END}", len(head), end


def read_turn(segment: str) -> tuple[str, str]:
    """Role and text of a rendered turn."""
    if not segment.startswith(START) or not segment.endswith(END):
        raise ValueError("not a rendered turn")
    role, found, text = segment[len(START) : -len(END)].partition(HEAD)
    if not found:
        raise ValueError("a rendered turn without a text mark")
    return unescape(role), unescape(text)


class Fold:
    """Fold the events of one turn, in the order of their sequence, into messages."""

    def __init__(self):
        self.parts, self.message = [], None

    def flush(self) -> list[tuple[int, str, str]]:
        """Sequence, role and text of the message begun."""
        out = [(*self.message, "".join(self.parts))] if self.message else []
        self.parts, self.message = [], None
        return out

    def __call__(self, role, seq, kind, text) -> list[tuple[int, str, str]]:
        """Messages that this event completes."""
        if kind not in ("open", "delta", "edit", "regenerate"):
            raise ValueError(f"unknown event {kind!r}")
        out = self.flush() if kind == "open" else []
        if not self.message:
            self.message = seq, role
        if kind != "delta":
            self.parts = []
        if kind != "regenerate":
            self.parts.append(text)
        return out


FIRST = -(1 << 63)


def _log(events: DataFrame) -> DataFrame:
    return events.select("conv_id", F.coalesce("turn", F.lit(FIRST)).alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("seq", F.lit(FIRST)).alias("seq"), "kind", F.coalesce("text", F.lit("")).alias("text"))


def _same_turn(left: DataFrame, right: DataFrame) -> Column:
    return left["conv_id"].eqNullSafe(right["_conv"]) & (left["turn"] == right["_turn"])


def valid_events(log: DataFrame) -> DataFrame:
    """log without the events that a regeneration of an earlier turn voids: those that came before it."""
    again = log.filter("kind = 'regenerate'").select(F.col("conv_id").alias("_conv")).distinct()
    turns = log.join(again, log["conv_id"].eqNullSafe(again["_conv"]), "left_semi").groupBy(F.col("conv_id").alias("_conv"), F.col("turn").alias("_turn")).agg(F.max(F.when(F.col("kind") == "regenerate", F.col("seq"))).alias("_last"))
    before = Window.partitionBy("_conv").orderBy("_turn").rowsBetween(Window.unboundedPreceding, -1)
    cuts = turns.withColumn("_cut", F.max("_last").over(before)).filter("_cut is not null").drop("_last")
    return log.join(cuts, _same_turn(log, cuts) & (log["seq"] < cuts["_cut"]), "left_anti")


def segments(events: DataFrame, learned: tuple[str, ...] = LEARNED) -> DataFrame:
    """Rendered messages, one row each. ``in_order`` sorts them: their concatenation is a conversation's formatted text."""
    columns = [x.split()[0] for x in SEGMENTS.split(", ")]

    def table(rows: list[tuple]) -> pd.DataFrame:
        return pd.DataFrame(rows, columns=columns).astype({"conv_id": "Int64"})

    def whole(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            done = table([(None, 0, 0, 0, role, *render(role, text, learned)) for role, text in zip(frame["role"], frame["text"])])
            yield done.assign(conv_id=frame["conv_id"].astype("Int64"), turn=frame["turn"], seq=frame["seq"])

    def folded(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        at, fold, n, rows = None, Fold(), 0, []

        def hand_on(messages: list[tuple[int, str, str]]) -> None:
            nonlocal n
            for seq, role, text in messages:
                rows.append((*at, n, seq, role, *render(role, text, learned)))
                n += 1

        for frame in frames:
            ids = [None if pd.isna(x) else int(x) for x in frame["conv_id"].astype("Int64")]
            for conv, turn, role, seq, kind, text in zip(ids, frame["turn"], frame["role"], frame["seq"], frame["kind"], frame["text"]):
                if at != (conv, turn):
                    hand_on(fold.flush())
                    at, n = (conv, turn), 0
                hand_on(fold(role, seq, kind, text))
            yield table(rows)
            rows.clear()
        hand_on(fold.flush())
        yield table(rows)

    log = _log(events)
    streamed = log.filter("not kind <=> 'open'").select(F.col("conv_id").alias("_conv"), F.col("turn").alias("_turn")).distinct()
    valid = valid_events(log)
    finished = valid.join(streamed, _same_turn(valid, streamed), "left_anti")
    parts = valid.join(streamed, _same_turn(valid, streamed), "left_semi").repartition("conv_id", "turn").sortWithinPartitions("conv_id", "turn", "seq", "role", "kind", "text")
    return finished.mapInPandas(whole, SEGMENTS).unionByName(parts.mapInPandas(folded, SEGMENTS))


def _said(segment: str) -> Column:
    """The segment without its end and its escapes, by which ties are ordered as their texts are."""
    said = F.expr(f"substring({segment}, 1, length({segment}) - {len(END)})")
    for first in sorted({c[0] for c in CONTROLS}):
        rest = "|".join(re.escape(c[1:]) for c in CONTROLS if c[0] == first)
        said = F.regexp_replace(said, f"({re.escape(first)})~(~*)({rest})", "$1$2$3")
    return said


def in_order(rendered: DataFrame) -> DataFrame:
    """Segments dealt by conversation, in its order."""
    return rendered.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "n", "seq", "role", _said("segment"))


def read_back(rendered: DataFrame) -> DataFrame:
    """Digests of each conversation, from its rendered turns: one row per conversation."""
    columns = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        at, rows, state = None, [], None

        def close() -> None:
            rows.append((at[0], state[0], state[1].hexdigest(), state[2], state[3].hexdigest(), state[4]))

        def batch() -> pd.DataFrame:
            out = pd.DataFrame(rows, columns=columns).astype({"conv_id": "Int64"})
            rows.clear()
            return out

        for frame in frames:
            for conv, segment, start, end in zip(frame["conv_id"], frame["segment"], frame["loss_start"], frame["loss_end"]):
                conv = None if pd.isna(conv) else int(conv)
                if at != (conv,):
                    if at:
                        close()
                    at, state = (conv,), [0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                role, text = read_turn(segment)
                loss = unescape(segment[start:end])
                state[0] += 1
                state[1].update(f"{role}\n{text}\n".encode())
                state[2] += len(loss)
                state[3].update(loss.encode())
                state[4] += len(segment)
            yield batch()
        if at:
            close()
            yield batch()

    return in_order(rendered).mapInPandas(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def conversation_events(turns: DataFrame, kind: Column | None = None) -> DataFrame:
    """A table of finished turns as a log: every row opens a message."""
    return turns.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", F.col("turn").cast("long").alias("seq"), (kind if kind is not None else F.lit("open")).alias("kind"), "text")


def op5_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    probe = "</s>[INST] ok [/INST]"
    extra = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(probe).alias("text"))
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text").unionByName(extra)
    return read_back(segments(conversation_events(turns)))
