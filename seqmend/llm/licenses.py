"""License scans: exact phrases, and an exact set-similarity join of text blocks with license templates.

A block is a run of consecutive words, half as long again as the template. It matches if
it holds at least ``containment`` of the template's distinct words. Template words are
ordered by how often they occur in the whole table, rarest first; a block that matches
must hold one of the first few (the prefix), must be long enough, and a word found late in
the order leaves too few to come. Blocks that fail these tests are never looked at, and
every block that matches is found.

Nulls: a null text is empty: no words, no labels, score 0. Equal rows are scanned each.
An empty table gives an empty result. Other columns are ignored. The score is the best
containment of a template that matches, 1 if a base phrase occurs, else 0. ``blocks``
holds every place where a template matches, in words from 0; the work on a text grows with
its length alone.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, slices

CONTAINMENT = 0.8
# Phrases whose words stand consecutively, and what they mean.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
# Wordings of well-known licenses.
TEMPLATES = (
    ("mit", "released under the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("apache-2", "licensed under the apache license version 2 0"),
    ("gpl-3", "licensed under the gnu general public license version 3"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc-by", "licensed under a creative commons attribution 4 0 international license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted"),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("all-rights-reserved", "all rights reserved"),
)
SCHEMA = "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, blocks array<struct<label:string,first:bigint,last:bigint,containment:double>>"
BLOCKS = pa.list_(pa.struct([("label", pa.string()), ("first", pa.int64()), ("last", pa.int64()), ("containment", pa.float64())]))


def words_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Each word's text, its code and the words that codes name: runs of digits, a-z and all beyond ASCII, A-Z lower-cased."""
    lists = pc.split_pattern_regex(pc.ascii_lower(pc.fill_null(texts, "")), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    owner = np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy()))
    flat = lists.flatten()
    full = pc.not_equal(flat, "").to_numpy(zero_copy_only=False)
    coded = flat.filter(pa.array(full)).dictionary_encode()
    return owner[full], coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.to_pylist()


def template_counts(docs: DataFrame, templates=TEMPLATES) -> dict[str, int]:
    """How often each template word occurs in the whole table: as many rows as the templates have words."""
    wanted = {w for _, t in templates for w in t.split()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, int] = {}
        for batch in slices(batches):
            _, codes, names = words_of(batch.column("text"))
            count = np.bincount(codes, minlength=len(names))
            for k, name in enumerate(names):
                if name in wanted:
                    total[name] = total.get(name, 0) + int(count[k])
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array(list(total.values()), pa.int64())], names=["word", "n"])

    rows = docs.select("text").mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()
    return {r["word"]: r["n"] for r in rows}


class Template:
    def __init__(self, label: str, text: str, counts: dict[str, int], containment: float):
        self.label = label
        self.words = sorted(set(text.split()), key=lambda w: (counts.get(w, 0), w))
        self.need = math.ceil(containment * len(self.words) - 1e-9)
        self.prefix = self.words[: len(self.words) - self.need + 1]
        self.span = len(text.split()) * 3 // 2

    def blocks(self, places: np.ndarray, ranks: np.ndarray, n: int) -> list[tuple[int, int, int]]:
        """(first word, last word, most template words) of what matches, blocks that overlap taken together.

        places: where template words stand among the n words of a text; ranks: their order.
        One pass over the places: two ends of a block move on, each word is counted in and out.
        """
        sure = places[ranks < len(self.prefix)]
        if n < self.need or not len(sure):
            return []
        # blocks around a prefix word begin and end within a span of it, and need so many template words there
        around = np.searchsorted(places, sure + self.span), np.searchsorted(places, sure - self.span, side="right")
        sure = sure[around[0] - around[1] >= self.need]
        if not len(sure):
            return []
        at = np.searchsorted(sure, places)
        ahead = (at < len(sure)) & (sure[np.minimum(at, len(sure) - 1)] - places < self.span)
        near = ahead | ((at > 0) & (places - sure[np.maximum(at, 1) - 1] < self.span))
        some, which = places[near].tolist(), ranks[near].tolist()
        held, distinct, first, out = [0] * len(self.words), 0, 0, []
        for place, rank in zip(some, which):
            held[rank] += 1
            distinct += held[rank] == 1
            while place - some[first] >= self.span:
                held[which[first]] -= 1
                distinct -= held[which[first]] == 0
                first += 1
            if distinct >= self.need:
                if out and some[first] <= out[-1][1]:
                    out[-1] = (out[-1][0], place, max(out[-1][2], distinct))
                else:
                    out.append((some[first], place, distinct))
        return out


def scan(docs: DataFrame, counts: dict[str, int], phrases=PHRASES, templates=TEMPLATES, containment: float = CONTAINMENT) -> DataFrame:
    """One row per document; see SCHEMA."""
    known = [Template(label, text, counts, containment) for label, text in templates]
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    types = [pa.int64()] * 5 + [pa.string()] * 2 + [pa.float64(), BLOCKS]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            owner, codes, words = words_of(batch.column("text"))
            code = {w: k for k, w in enumerate(words)}
            n = np.bincount(owner, minlength=batch.num_rows)
            starts = np.cumsum(n) - n
            base: dict[int, list] = {}
            for phrase, label in phrases.items():
                own = [code.get(w, -1) for w in phrase.split()]
                m = len(codes) - len(own) + 1
                if min(own) < 0 or m <= 0:
                    continue
                hit = codes[:m] == own[0]
                for k in range(1, len(own)):
                    hit &= codes[k : k + m] == own[k]
                hit &= owner[:m] == owner[len(own) - 1 :]
                for at in np.flatnonzero(hit):
                    base.setdefault(int(owner[at]), []).append((int(at - starts[owner[at]]), label))
            more: dict[int, list[dict]] = {}
            for t in known:
                rank = np.full(len(words) + 1, -1)
                rank[[code.get(w, len(words)) for w in t.words]] = np.arange(len(t.words))
                rank[len(words)] = -1
                own = rank[codes]
                docs_hit = np.unique(owner[(own >= 0) & (own < len(t.prefix))])
                if not len(docs_hit):
                    continue
                held = np.flatnonzero(own >= 0)
                at = np.searchsorted(owner[held], docs_hit), np.searchsorted(owner[held], docs_hit, side="right")
                for d, a, b in zip(docs_hit, *at):
                    if b - a < t.need:
                        continue
                    for first, last, most in t.blocks(held[a:b] - starts[d], own[held[a:b]], int(n[d])):
                        more.setdefault(int(d), []).append({"label": t.label, "first": first, "last": last, "containment": most / len(t.words)})
            rows = []
            for k, doc_id in enumerate(batch.column("doc_id").to_pylist()):
                places, own = base.get(k, []), more.get(k, [])
                labels = {x for _, x in places}
                score = 1.0 if labels else max((x["containment"] for x in own), default=0.0)
                at = [p for p, _ in places]
                rows.append((doc_id, int(n[k]), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(labels)), ",".join(sorted(labels | {x["label"] for x in own})), score, own))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), types)], names=names)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, SCHEMA)


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return scan(docs, template_counts(docs))
