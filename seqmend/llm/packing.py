"""Best-fit decreasing packing of documents into token sequences.

Three passes, each over less: texts become pieces (a few numbers each, written down);
counts of the piece lengths, at most one for each possible length, are packed on the
driver by best-fit decreasing with a segment tree over remaining capacities; every piece
then finds its place from its number among the pieces of its length. Pieces of one
length are interchangeable, so the driver places runs of them, and the packing is the
one that placing them singly would give.

Token ids: the texts' ids by the public tokenizer, then the end id. Text is cut before
single spaces, where the tokenizer's own splitting always cuts, so that each different
chunk of a batch is encoded once; texts with two white-space characters in a row before
a word go to the tokenizer whole.

Nulls: a null text is empty and gives one piece, the end id. Equal rows and repeated
ids are pieces of their own. An empty table gives no sequences.
"""

from __future__ import annotations

import base64
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, number_within, ragged_take, settle, slices

CAPACITY, END_ID, TOKENIZER, RANKS = 1024, 2, "byte_bpe_50k.json", "byte_bpe_50k.tiktoken"
#: White space before a space: there the tokenizer's pattern looks across the space.
ENTANGLED = r"[\s\x{1c}-\x{1f}\x{85}\p{Z}] "
#: First character that is not Latin.
LATIN = "\u0250"
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def tokenizer_file(name: str = TOKENIZER, folder: str | None = None) -> str:
    if folder:
        return os.path.join(folder, name)
    from seqmend import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """Ids of texts, each different chunk of a call encoded once.

    Chunks of Latin text go to the rank file of the same vocabulary, all in one call:
    the tokenizer cuts before a single space in any case, so their ids are told apart by
    counting bytes. Other chunks go to the tokenizer itself.
    """

    def __init__(self, file: str, ranks: str | None = None):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(file)
        self.tokenizer.encode_special_tokens = True  # their strings in a text are ordinary text
        self.quick = None
        if ranks:
            import tiktoken
            from seqmend._tokenizer_assets import PATTERN

            with open(ranks, "rb") as lines:
                known = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
            self.quick = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=known, special_tokens={})
            self.width = np.zeros(max(known.values()) + 1, np.int64)
            self.width[list(known.values())] = [len(x) for x in known]

    def singly(self, chunks: list[str]) -> list[np.ndarray]:
        out = []
        for at in range(0, len(chunks), 1024):
            out += [np.array(x.ids, np.uint32) for x in self.tokenizer.encode_batch(chunks[at : at + 1024], add_special_tokens=False)]
        return out

    def chunk_ids(self, heads: list[str], tails: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of heads and then of tails, each tail with a space before it, and where each begins."""
        n = len(heads)
        plain = np.array([x[-1:] > " " and not x[-1:].isspace() and (x.isascii() or max(x) < LATIN) for x in tails], bool) if self.quick else np.zeros(len(tails), bool)
        together = [f" {t}" for t, p in zip(tails, plain) if p]
        alone = self.singly([*heads, *(f" {t}" for t, p in zip(tails, plain) if not p)])
        length = np.zeros(n + len(tails), np.int64)
        order = np.concatenate([np.arange(n), n + np.flatnonzero(~plain), n + np.flatnonzero(plain)])
        length[order[: len(alone)]] = [len(x) for x in alone]
        ids = np.concatenate(alone) if alone else np.zeros(0, np.uint32)
        if together:
            quick = np.asarray(self.quick.encode_to_numpy("".join(together), disallowed_special=()), np.uint32)
            ends = np.cumsum([len(x.encode()) for x in together])
            tokens = np.searchsorted(np.cumsum(self.width[quick]), ends) + 1
            length[order[len(alone) :]] = np.diff(tokens, prepend=0)
            ids = np.concatenate([ids, quick])
        at = np.zeros(len(order) + 1, np.int64)
        at[1:] = np.cumsum(length[order])
        back = np.empty(len(order), np.int64)
        back[order] = np.arange(len(order))
        return ragged_take(ids, at, back), np.concatenate([[0], np.cumsum(length)])

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts end to end, and where each text's begin."""
        texts = pc.fill_null(texts, "")
        whole = pc.match_substring_regex(texts, ENTANGLED).to_numpy(zero_copy_only=False)
        lists = pc.split_pattern(texts, " ")
        if whole.any():
            kept = [[t] if w else x for t, w, x in zip(texts.to_pylist(), whole, lists.to_pylist())]
            lists = pa.array(kept, pa.list_(pa.string()))
        offsets = lists.offsets.to_numpy().astype(np.int64)
        offsets -= offsets[0]
        flat = lists.flatten()
        first = np.zeros(len(flat), bool)
        first[offsets[:-1]] = True
        heads = pc.filter(flat, pa.array(first)).dictionary_encode()
        tails = pc.filter(flat, pa.array(~first)).dictionary_encode()
        ids, starts = self.chunk_ids(heads.dictionary.to_pylist(), tails.dictionary.to_pylist())
        codes = np.empty(len(flat), np.int64)
        codes[first] = heads.indices.to_numpy(zero_copy_only=False)
        codes[~first] = tails.indices.to_numpy(zero_copy_only=False).astype(np.int64) + len(heads.dictionary)
        length = np.concatenate([[0], np.cumsum((starts[1:] - starts[:-1])[codes])])
        return ragged_take(ids, starts, codes), length[offsets]


def cut(tokens: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: the capacity each, but the first may be shorter."""
    head = tokens % capacity or min(capacity, tokens)
    return [(0, head)] + [(at, capacity) for at in range(head, tokens, capacity)]


def pieces(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, file: str | None = None) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32."""
    file, ranks = (file, None) if file else (tokenizer_file(), tokenizer_file(RANKS))
    names = [x.split()[0] for x in PIECES.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        encode = Encoder(file, ranks)
        for batch in slices(batches):
            ids, starts = encode(batch.column("text"))
            rows = []
            for k, doc_id in enumerate(batch.column("doc_id").to_pylist()):
                own = np.append(ids[starts[k] : starts[k + 1]], np.uint32(end_id)).astype("<u4")
                for n, (at, length) in enumerate(cut(len(own), capacity)):
                    rows.append((doc_id, n, at, length, zlib.crc32(own[at : at + length].tobytes())))
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), types)], names=names)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, PIECES)


class TightestFit:
    """Segment tree over remaining capacities 0..capacity: which of them have an open bin."""

    def __init__(self, capacity: int):
        self.width = 1 << capacity.bit_length()
        self.open = [0] * (2 * self.width)

    def add(self, left: int, bins: int) -> None:
        k = left + self.width
        while k:
            self.open[k] += bins
            k >>= 1

    def find(self, need: int) -> int | None:
        """The least remaining capacity of ``need`` or more that an open bin has."""
        k = need + self.width
        if self.open[k]:
            return need
        while k > 1:
            if not k & 1 and self.open[k + 1]:
                k += 1
                while k < self.width:
                    k = 2 * k if self.open[2 * k] else 2 * k + 1
                return k - self.width
            k >>= 1
        return None


def best_fit_runs(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int, int]]:
    """Best-fit decreasing of ``counts[length]`` pieces: runs (length, first piece, pieces, first bin, pieces per bin, offset).

    Pieces are numbered within their length. A run fills consecutive bins that all had
    the same capacity left, as placing its pieces one by one would.
    """
    tree, bins, next_bin, runs = TightestFit(capacity), [[] for _ in range(capacity + 1)], 0, []
    for length in sorted(counts, reverse=True):
        piece, rest = 0, counts[length]
        while rest:
            left = tree.find(length)
            if left is None:
                left, per = capacity, capacity // length
                first, n = next_bin, -(-rest // per)
                next_bin += n
            else:
                first, n = bins[left].pop()
                tree.add(left, -n)
                per = left // length
                used = min(n, -(-rest // per))
                if used < n:
                    bins[left].append((first + used, n - used))
                    tree.add(left, n - used)
                n = used
            put = min(rest, n * per)
            runs.append((length, piece, put, first, per, capacity - left))
            full, last = divmod(put, per)
            for at, m, k in ((first, full, per), (first + full, 1 if last else 0, last)):
                if m:
                    bins[left - k * length].append((at, m))
                    tree.add(left - k * length, m)
            piece, rest = piece + put, rest - put
    return runs


def pack(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, file: str | None = None) -> DataFrame:
    """One row per piece with its sequence_id and its offset there."""
    cut_up = settle(pieces(docs, capacity, end_id, file), "pieces")
    counts = {int(r["length"]): r["n"] for r in cut_up.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most ``capacity`` rows
    runs = best_fit_runs(counts, capacity)
    by_length: dict[int, np.ndarray] = {}
    for run in runs:
        by_length.setdefault(run[0], []).append(run[1:])
    by_length = {k: np.array(v, np.int64) for k, v in by_length.items()}
    numbered = number_within(cut_up, ["length"], [F.col("doc_id"), F.col("piece"), F.col("ids_crc32"), F.col("start")], "_n")

    def place(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            length, n = frame["length"].to_numpy(), frame["_n"].to_numpy()
            sequence, offset = np.empty(len(frame), np.int64), np.empty(len(frame), np.int64)
            for own in np.unique(length):
                at, runs = np.flatnonzero(length == own), by_length[int(own)]
                run = runs[np.searchsorted(runs[:, 0], n[at], side="right") - 1]
                k = n[at] - run[:, 0]
                sequence[at], offset[at] = run[:, 2] + k // run[:, 3], run[:, 4] + k % run[:, 3] * own
            yield frame.drop(columns="_n").assign(sequence_id=sequence, offset=offset)

    order = cut_up.columns
    return numbered.select(*order, "_n").mapInPandas(place, f"{PIECES}, sequence_id long, offset long")


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir).select("doc_id", "text"))
