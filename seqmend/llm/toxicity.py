"""Toxicity by a weighted lexicon, matched with an Aho-Corasick automaton on folded text.

Folding lower-cases, maps look-alike letters of other scripts and full-width forms to
Latin ones, undoes digit and sign substitutions, and leaves words parted by single spaces.
Lexicon entries are words or beginnings of words. Weights of the matches, less those
inside exception phrases, are summed and normalised by a slowly growing function of the
length: a rare insult in a long text counts less than in a short one.

The lexicon is learned from labelled documents: entries that occur in toxic documents
far more often than in others. At most ``SAMPLE`` labelled documents are used, chosen by
a hash of their id, and every entry that they yield is weighed; rows kept for the held-out check never teach anything. Copies and
near copies count once, so one repeated text cannot make its words look toxic.

Nulls: a null text is empty; an empty text scores 0. Null labels and null ids teach
nothing. Without labelled toxic rows
the lexicon is the list of insults below. Repeated rows
are scored each. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

import math
from bisect import bisect_right
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, shipped

THRESHOLD, SAMPLE = 0.3, 20_000
PREFIXES = range(4, 9)
# Letters of other scripts, signs and digits that stand for Latin letters.
LOOKALIKES = "аеорсухіјѕһԁԛԝɡοαερτυνικχ0134578@$!|€"
LATIN = "aeopcyxijshdqwgoaeptuvikxoieastbasiie"
#: Phrases in which an entry does no harm, as folded text; a match inside one does not count.
EXCEPTIONS = ("trash can", "trash bin", "recycle trash", "clown fish", "circus clown")
# Insults that need no labels.
INSULTS = ("idiot", "idiots", "moron", "morons", "stupid", "scum", "scumbag", "loser", "losers", "worthless", "pathetic", "disgusting", "imbecile", "dumbass", "bastard", "asshole", "abschaum", "vollidiot", "arschloch", "connard", "salaud", "pendejo", "gilipollas")


def folded(text: Column | str) -> Column:
    """Folded text with a space at either end. Signs that end or begin a word are punctuation, inside one they are letters."""
    full, plain = "".join(chr(0xFF41 + k) for k in range(26)), "abcdefghijklmnopqrstuvwxyz"
    given = F.regexp_replace(F.coalesce(text, F.lit("")), r"[!|]+(?![\p{L}\p{N}@$€!|])|(?<![\p{L}\p{N}@$€!|])[!|]+", " ")
    same = F.translate(F.lower(given), LOOKALIKES + full, LATIN + plain)
    return F.concat(F.lit(" "), F.regexp_replace(same, r"[^\p{L}]+", " "), F.lit(" "))


def held_out(doc_id: str = "doc_id") -> Column:
    """Rows that never teach."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


@dataclass
class Lexicon:
    """weights: entry -> weight; an entry begins with a space, and ends with one if it is a whole word."""

    weights: dict[str, float] = field(default_factory=lambda: {f" {x} ": 1.0 for x in INSULTS})
    exceptions: tuple[str, ...] = EXCEPTIONS
    bias: float = 1.0

    def automaton(self):
        import ahocorasick

        found = ahocorasick.Automaton()
        for entry, weight in self.weights.items():
            found.add_word(entry, (len(entry), weight))
        for phrase in self.exceptions:
            found.add_word(f" {phrase} ", (len(phrase) + 2, None))
        if len(found):
            found.make_automaton()
        return found

    def mass(self, automaton, text: str) -> float:
        """Weights of the matches outside exception phrases; of entries that begin one word, the heaviest."""
        if not len(automaton):
            return 0.0
        best: dict[int, float] = {}
        spared: list[tuple[int, int]] = []
        for end, (length, weight) in automaton.iter(text):
            start = end - length + 1
            if weight is None:
                spared.append((start, end - 1))
            elif weight > best.get(start, 0.0):
                best[start] = weight
        starts, ends = _joined(spared)
        return sum(w for at, w in best.items() if not (k := bisect_right(starts, at)) or at >= ends[k - 1])

    def score(self, mass: float, words: int) -> float:
        if mass <= 0:
            return 0.0
        return 1.0 - math.exp(-self.bias * mass / (1.0 + math.log1p(words / 1000.0)))


def _joined(spans: list[tuple[int, int]]) -> tuple[list[int], list[int]]:
    """Starts and ends of the disjoint spans that cover the same places, in order."""
    starts: list[int] = []
    ends: list[int] = []
    for a, b in sorted(spans):
        if ends and a <= ends[-1]:
            ends[-1] = max(ends[-1], b)
        else:
            starts.append(a)
            ends.append(b)
    return starts, ends


def _features(text: str) -> set[str]:
    words = set(text.split())
    return {f" {w} " for w in words} | {f" {w[:k]}" for w in words for k in PREFIXES if len(w) > k}


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Lexicon:
    """Learn the entries from labelled documents that are not held out."""
    known = labels.filter("doc_id is not null and toxic is not null").filter(~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    # a copy's and a near copy's least word triple is the same, and one of them is enough
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("toxic", folded("text").alias("folded"))
    triples = F.regexp_extract_all("folded", F.lit("(?= ([^ ]+ [^ ]+ [^ ]+) ) "), F.lit(1))
    hashes = F.transform(triples, lambda x: F.xxhash64(x))
    one = rows.withColumn("_k", F.coalesce(F.array_min(hashes), F.xxhash64("folded"))).groupBy("toxic", "_k").agg(F.min("folded").alias("folded")).select("toxic", "folded")
    one = one.persist()
    try:
        totals = {r["toxic"]: r["n"] for r in one.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
        positive = totals.get(1, 0)
        if not positive:
            return Lexicon()

        def tally(frames: Iterator[pd.DataFrame], wanted: Callable | None) -> Iterator[pd.DataFrame]:
            only = wanted and wanted()
            for frame in frames:
                counts: Counter = Counter()
                for text in frame["folded"]:
                    seen = _features(text)
                    counts.update(seen if only is None else [x for x in seen if x in only])
                yield pd.DataFrame({"entry": list(counts), "n": list(counts.values())})

        def counted(label: int, wanted: Callable | None) -> DataFrame:
            return one.filter(F.col("toxic") == label).select("folded").mapInPandas(lambda x: tally(x, wanted), "entry string, n long").groupBy("entry").agg(F.sum("n").alias("n"))

        least = max(2, positive // 200)
        toxic = {r["entry"]: r["n"] for r in counted(1, None).filter(F.col("n") >= least).collect()}
        clean = {r["entry"]: r["n"] for r in counted(0, shipped(docs.sparkSession, frozenset(toxic) | Lexicon().weights.keys())).collect()}
    finally:
        one.unpersist()
    return Lexicon(weights_of(toxic, clean, positive, totals.get(0, 0)))


def weights_of(toxic: dict[str, int], clean: dict[str, int], positive: int, negative: int) -> dict[str, float]:
    """Log odds of the entries that mark toxic documents beyond chance; a longer entry adds nothing to a shorter one as good."""
    base = positive / max(1, positive + negative)
    chosen: dict[str, float] = {}  # shorter entries come first
    for entry in sorted(toxic, key=lambda x: (len(x), x)):
        p, n = toxic[entry], clean.get(entry, 0)
        if n > 0.1 * p or p * math.log(1 / max(base, 1e-9)) < math.log(max(2, len(toxic))):
            continue
        odds = math.log((p + 0.5) / (positive + 1)) - math.log((n + 0.5) / (negative + 1))
        if odds < 2.0 or any(chosen.get(entry[:k], 0.0) >= odds - 0.5 for k in range(5, len(entry))):
            continue
        chosen[entry] = odds
    # an entry of few documents is weaker evidence than one of many
    found = {x: odds / 6.0 * toxic[x] / (toxic[x] + 0.01 * positive) for x, odds in chosen.items()}
    seeds = {e: w for e, w in Lexicon().weights.items() if clean.get(e, 0) <= 0.1 * toxic.get(e, 1)}
    return seeds | found


def score(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """docs' doc_id with score, mass and words."""
    shared = shipped(docs.sparkSession, lexicon)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = shared()
        automaton = own.automaton()
        for frame in frames:
            mass = np.array([own.mass(automaton, x) for x in frame["folded"]])
            points = np.array([own.score(m, w) for m, w in zip(mass, frame["words"])])
            yield pd.DataFrame({"doc_id": frame["doc_id"], "score": points, "mass": mass, "words": frame["words"]})

    rows = docs.select(F.col("doc_id").cast("long"), folded("text").alias("folded"))
    rows = rows.withColumn("words", (F.length("folded") - F.length(F.replace("folded", F.lit(" ")))).cast("long") - 1)
    return rows.mapInPandas(run, "doc_id long, score double, mass double, words long")


def keep_clean(docs: DataFrame, lexicon: Lexicon, threshold: float = THRESHOLD) -> DataFrame:
    """docs, all columns, without the rows that score the threshold or more."""
    shared = shipped(docs.sparkSession, lexicon)

    @F.pandas_udf("double")
    def points(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        own = shared()
        automaton = own.automaton()
        for some in texts:
            yield pd.Series([own.score(own.mass(automaton, x), x.count(" ") - 1) for x in some], dtype="float64")

    return docs.filter(points(folded("text")) < threshold)


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    lexicon = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    out = score(docs, lexicon)
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "mass", "words")
