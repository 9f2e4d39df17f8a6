"""Token counts by dynamic programming that texts share through a trie.

Pre-tokens are words between white space, marked at their beginning. A unigram model
gives each piece of the public vocabulary a score; a pre-token's best segmentation
follows from the best scores of its prefixes. Distinct pre-tokens are inserted in a trie,
each node holds the best score and token count of its prefix, so a prefix that many words
share is computed once. The trie is built and scored level by level, all nodes of a depth
at once; pieces are found by a 64-bit hash of their letters.

Scores: a piece's score is the logarithm of its share among the pieces of the best
segmentations of the whole table, taken with first scores that fall with the piece's place
in the vocabulary (one round of hard expectation maximisation; half a use for every piece).
A character without a piece costs its UTF-8 bytes, each a little dearer than the rarest
piece. Of equal scores the one with fewer tokens counts.

Memory: a trie holds the words of one slice of a batch; words of over ``LONG`` letters
are scored one by one, with a list over their letters.

Nulls: a null or blank text has no tokens. Equal rows are counted each. An empty table
gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, shipped, slices

VOCABULARY, MARK, LONG = "piece_bpe_32k.model", "▁", 64
SCHEMA = "doc_id long, n_pretokens long, n_distinct long, n_tokens long, score double"
BASE = np.uint64(0x9E3779B97F4A7C15)


def vocabulary(file: str | None = None) -> list[str]:
    import sentencepiece

    if file is None:
        from seqmend import _tokenizer_assets

        file = _tokenizer_assets.path(VOCABULARY)
    model = sentencepiece.SentencePieceProcessor(model_file=file)
    return [model.id_to_piece(k) for k in range(model.get_piece_size()) if not (model.is_control(k) or model.is_unknown(k) or model.is_byte(k))]


class Unigram:
    """Pieces with scores, and the score of a byte that no piece covers."""

    def __init__(self, pieces: list[str], scores: list[float]):
        self.pieces, self.scores = pieces, np.array(scores, np.float64)
        self.byte = float(self.scores.min(initial=0.0)) - 1.0
        self.longest = max(map(len, pieces), default=1)
        self.index = {p: k for k, p in enumerate(pieces)}
        by_length: dict[int, list[int]] = {}
        for k, p in enumerate(pieces):
            by_length.setdefault(len(p), []).append(k)
        self.tables = {}
        for n, ids in by_length.items():
            letters = np.frombuffer("".join(pieces[k] for k in ids).encode("utf-32-le"), np.uint32).reshape(len(ids), n).astype(np.uint64)
            hashes = np.zeros(len(ids), np.uint64)
            for c in letters.T:
                hashes = hashes * BASE + c + np.uint64(1)
            order = np.argsort(hashes)
            seen = np.zeros(1 << 16, bool)
            seen[(hashes >> np.uint64(48)).astype(np.int64)] = True
            self.tables[n] = hashes[order], np.array(ids)[order], seen

    @classmethod
    def by_rank(cls, pieces: list[str]) -> Unigram:
        return cls(pieces, [-math.log(rank + 1) for rank in range(len(pieces))])

    @classmethod
    def by_use(cls, pieces: list[str], uses: np.ndarray) -> Unigram:
        return cls(pieces, (np.log(uses + 0.5) - math.log(uses.sum() + 0.5 * max(1, len(pieces)))).tolist())

    def found(self, n: int, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of the hashes of n letters are pieces: their places and the pieces' ids."""
        if n not in self.tables:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        known, ids, seen = self.tables[n]
        maybe = np.flatnonzero(seen[(hashes >> np.uint64(48)).astype(np.int64)])
        at = np.minimum(np.searchsorted(known, hashes[maybe]), len(known) - 1)
        same = known[at] == hashes[maybe]
        return maybe[same], ids[at[same]]


class ForwardTrie:
    """The trie of some words: best score, count and last piece of every prefix."""

    def __init__(self, words: list[str], model: Unigram):
        self.model = model
        length = np.array([len(w) for w in words], np.int64)
        letters = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32).astype(np.int64)
        order = np.argsort(-length, kind="stable")
        begin = (np.cumsum(length) - length)[order]
        sizes = length[order]
        node = np.zeros(len(words), np.int64)  # of each word so far, longest first
        self.parent, self.best, self.count = [np.zeros(1, t) for t in (np.int64, np.float64, np.int64)]
        self.back, self.piece = np.zeros(1, np.int64), np.full(1, -1, np.int64)
        self.hash, self.levels = np.zeros(1, np.uint64), []
        powers = np.cumprod(np.concatenate([[np.uint64(1)], np.full(model.longest, BASE, np.uint64)]))
        for depth in range(1, int(sizes.max(initial=0)) + 1):
            alive = int(np.searchsorted(-sizes, -depth, side="right"))
            keys, own = np.unique(node[:alive] << 21 | letters[begin[:alive] + depth - 1], return_inverse=True)
            start = len(self.parent)
            node[:alive] = start + own
            self._level(keys >> 21, keys & 0x1FFFFF, depth, powers)
            self.levels.append((start, len(self.parent)))
        self.end = np.empty(len(words), np.int64)
        self.end[order] = node

    def _level(self, up: np.ndarray, letter: np.ndarray, depth: int, powers: np.ndarray) -> None:
        """Add the nodes of a depth: a node's best is that of an ancestor and the piece between."""
        model = self.model
        code = self.hash[up] * BASE + letter.astype(np.uint64) + np.uint64(1)
        width = 1 + (letter > 0x7F) + (letter > 0x7FF) + (letter > 0xFFFF)
        best, count = self.best[up] + model.byte * width, self.count[up] + width
        back, piece, above = up.copy(), np.full(len(up), -1, np.int64), up
        for n in range(1, min(depth, model.longest) + 1):
            at, ids = model.found(n, code - self.hash[above] * powers[n])
            if len(at):
                now, tokens = self.best[above[at]] + model.scores[ids], self.count[above[at]] + 1
                if n == 1:  # a piece of one letter takes the place of its bytes
                    better = np.ones(len(at), bool)
                else:
                    better = (now > best[at]) | ((now == best[at]) & (tokens < count[at]))
                at, ids = at[better], ids[better]
                best[at], count[at], back[at], piece[at] = now[better], tokens[better], above[at], ids
            above = self.parent[above]
        for name, new in (("parent", up), ("best", best), ("count", count), ("back", back), ("piece", piece), ("hash", code)):
            setattr(self, name, np.concatenate([getattr(self, name), new]))

    def uses(self, times: np.ndarray) -> np.ndarray:
        """How often each piece stands in the best segmentations of the words, each word so many times."""
        weight = np.zeros(len(self.parent))
        np.add.at(weight, self.end, times)
        out = np.zeros(len(self.model.pieces))
        for start, end in reversed(self.levels):
            known = self.piece[start:end] >= 0
            np.add.at(out, self.piece[start:end][known], weight[start:end][known])
            np.add.at(weight, self.back[start:end], weight[start:end])
        return out


def long_word(word: str, model: Unigram) -> tuple[int, float, list[int]]:
    """Tokens, score and pieces of one word, by the same rule."""
    best, count, last = [0.0], [0], [(0, -1)]
    for end, letter in enumerate(word, 1):
        width = len(letter.encode())
        own = model.index.get(letter)
        step, tokens, piece = (model.scores[own], 1, own) if own is not None else (model.byte * width, width, -1)
        now, n, back = best[end - 1] + step, count[end - 1] + tokens, (end - 1, piece)
        for start in range(end - 2, max(-1, end - model.longest - 1), -1):
            own = model.index.get(word[start:end])
            if own is not None:
                other = best[start] + model.scores[own]
                if other > now or (other == now and count[start] + 1 < n):
                    now, n, back = other, count[start] + 1, (start, own)
        best.append(now)
        count.append(n)
        last.append(back)
    at, pieces = len(word), []
    while at:
        at, piece = last[at]
        pieces.append(piece)
    return count[-1], float(best[-1]), pieces


def _pretokens(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Each pre-token's text, its code, and the marked pre-tokens that codes name."""
    lists = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
    owner = np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy()))
    flat = lists.flatten()
    full = pc.not_equal(flat, "").to_numpy(zero_copy_only=False)
    coded = flat.filter(pa.array(full)).dictionary_encode()
    return owner[full], coded.indices.to_numpy(zero_copy_only=False), [MARK + w for w in coded.dictionary.to_pylist()]


def fit(docs: DataFrame, file: str | None = None) -> Unigram:
    """Scores from the use of the pieces in the whole table; the driver gets one row for each piece of the vocabulary."""
    pieces = vocabulary(file)
    first = shipped(docs.sparkSession, Unigram.by_rank(pieces))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = first()
        total = np.zeros(len(pieces))
        for batch in slices(batches):
            _, codes, words = _pretokens(batch.column("text"))
            times = np.bincount(codes, minlength=len(words))
            short = np.array([len(w) <= LONG for w in words], bool)
            if short.any():
                total += ForwardTrie([w for w, s in zip(words, short) if s], model).uses(times[short])
            for k in np.flatnonzero(~short):
                for piece in long_word(words[k], model)[2]:
                    if piece >= 0:
                        total[piece] += times[k]
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int64()), pa.array(total[used].astype(np.int64))], names=["piece", "n"])

    uses = np.zeros(len(pieces))
    for r in docs.select("text").mapInArrow(run, "piece long, n long").groupBy("piece").agg(F.sum("n").alias("n")).collect():
        uses[r["piece"]] = r["n"]
    return Unigram.by_use(pieces, uses)


def token_counts(docs: DataFrame, model: Unigram | None = None, file: str | None = None) -> DataFrame:
    """One row per document; see SCHEMA."""
    shared = shipped(docs.sparkSession, model or fit(docs, file))
    names = [x.split()[0] for x in SCHEMA.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared()
        for batch in slices(batches):
            owner, codes, words = _pretokens(batch.column("text"))
            tokens, score = np.zeros(len(words), np.int64), np.zeros(len(words))
            short = np.array([len(w) <= LONG for w in words], bool)
            if short.any():
                trie = ForwardTrie([w for w, s in zip(words, short) if s], own)
                tokens[short], score[short] = trie.count[trie.end], trie.best[trie.end]
            for k in np.flatnonzero(~short):
                tokens[k], score[k], _ = long_word(words[k], own)
            n = batch.num_rows
            first = np.unique(owner.astype(np.int64) * (len(words) + 1) + codes)
            arrays = [
                batch.column("doc_id"),
                pa.array(np.bincount(owner, minlength=n)),
                pa.array(np.bincount(first // (len(words) + 1), minlength=n)),
                pa.array(np.bincount(owner, tokens[codes] if len(words) else None, minlength=n).astype(np.int64)),
                pa.array(np.bincount(owner, score[codes] if len(words) else None, minlength=n).astype(np.float64)),
            ]
            yield pa.RecordBatch.from_arrays(arrays, names=names)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, SCHEMA)


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(documents(spark, sf_dir).select("doc_id", "text"))
