"""Packing, licenses, token counts, chat and toxicity against plain versions of themselves."""

import hashlib
import math
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from seqmend.llm import chat, licenses, packing, tokens, toxicity

# --- op2


@pytest.fixture(scope="module")
def encoder():
    return packing.Encoder(packing.tokenizer_file(), packing.tokenizer_file(packing.RANKS))


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(st.sampled_from(list("abT'st1 .,!\n\t éßñ日\U0001f600<|>endoftext")), max_size=40), min_size=1, max_size=5))
def test_encoder_equals_the_tokenizer(encoder, some):
    ids, starts = encoder(pa.array(some))
    assert [ids[a:b].tolist() for a, b in zip(starts, starts[1:])] == [encoder.tokenizer.encode(x, add_special_tokens=False).ids for x in some]


def naive_best_fit(lengths, capacity):
    bins = []
    for n in sorted(lengths, reverse=True):
        fit = [k for k, left in enumerate(bins) if left >= n]
        if fit:
            bins[min(fit, key=lambda k: bins[k])] -= n
        else:
            bins.append(capacity - n)
    return sorted(bins)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 20), max_size=60))
def test_runs_equal_best_fit_one_by_one(lengths):
    counts = {n: lengths.count(n) for n in set(lengths)}
    left = {}
    for length, first, n, bin_, per, offset in packing.best_fit_runs(counts, 20):
        for k in range(n):
            b = bin_ + k // per
            assert left.get(b, 20) == 20 - offset - k % per * length and left.get(b, 20) >= length
            left[b] = left.get(b, 20) - length
    assert sorted(left.values()) == naive_best_fit(lengths, 20)


def check_packing(docs, rows, encoder):
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    want = []
    for doc_id, text in docs:
        ids = np.array(encoder.tokenizer.encode(text or "", add_special_tokens=False).ids + [2], "<u4")
        want += [(doc_id, k, a, n, zlib.crc32(ids[a : a + n].tobytes())) for k, (a, n) in enumerate(packing.cut(len(ids), 1024))]
    assert sorted(map(str, want)) == sorted(str((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])) for r in rows)


def test_packing(spark, data, edge_docs, no_docs, texts, encoder):
    check_packing(texts, packing.op2_best_fit_packing(spark, data).collect(), encoder)
    check_packing([(r["doc_id"], r["text"]) for r in edge_docs.collect()], packing.pack(edge_docs).collect(), encoder)
    assert packing.pack(no_docs).count() == 0


# --- op3


def plain_license(text):
    low = (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
    hits = [(k, x) for p, x in licenses.PHRASES.items() for k in range(len(w)) if w[k : k + len(p.split())] == p.split()]
    base, score = {x for _, x in hits}, 1.0 if hits else 0.0
    found = set()
    for label, template in licenses.TEMPLATES:
        t, span = set(template.split()), len(template.split()) * 3 // 2
        best = max((len(t & set(w[k : k + span])) / len(t) for k in range(len(w)) if w[k] in t), default=0)
        if best >= licenses.CONTAINMENT - 1e-9:
            found.add(label)
            score = max(score, best)
    at = [k for k, _ in hits]
    return len(w), len(hits), min(at, default=None), max(at, default=None), ",".join(sorted(base)), ",".join(sorted(base | found)), score


def test_licenses(spark, data, edge_docs, no_docs, texts):
    rows = licenses.op3_license_scan(spark, data).collect()
    own = dict(texts)
    for r in rows:
        want = plain_license(own[r["doc_id"]])
        assert tuple(r)[1:7] == want[:6] and abs(r["score"] - want[6]) < 1e-9
    assert any(r["labels"] for r in rows)
    tricky = ["licensed under the gnu general public license, version 3", "all right reserved", "rights all reserved", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software", "under the mit license under the MIT license", "version 2 of the apache license", "license the under licensed apache 0 2 version"]
    df = spark.createDataFrame(list(enumerate(tricky)), "doc_id long, text string")
    for r in licenses.scan(df, licenses.template_counts(df)).collect():
        want = plain_license(tricky[r["doc_id"]])
        assert tuple(r)[1:7] == want[:6] and abs(r["score"] - want[6]) < 1e-9
        low = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", tricky[r["doc_id"]].lower())
        assert all(x["containment"] >= licenses.CONTAINMENT and 0 <= x["first"] <= x["last"] < len(low) for x in r["blocks"])
    assert licenses.scan(edge_docs, {}).count() == edge_docs.count() and licenses.scan(no_docs, {}).count() == 0


def test_a_text_full_of_license_words_is_read_once(spark):
    text = "license version software is the permission granted of " * 100_000
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    began = time.perf_counter()
    row = licenses.scan(df, licenses.template_counts(df)).first()
    assert row["n_words"] == 800_000 and time.perf_counter() - began < 60


# --- op10


def plain_count(word, scores, longest, byte):
    """Tokens, score and pieces of a word, cut by cut."""
    best = [(0.0, 0, ())]
    for end, c in enumerate(word, 1):
        width = len(c.encode())
        one = best[end - 1]
        options = [(one[0] + scores[c], one[1] + 1, (*one[2], c)) if c in scores else (one[0] + byte * width, one[1] + width, one[2])]
        for a in range(end - 2, max(-1, end - longest - 1), -1):
            if word[a:end] in scores:
                options.append((best[a][0] + scores[word[a:end]], best[a][1] + 1, (*best[a][2], word[a:end])))
        best.append(max(options, key=lambda x: (x[0], -x[1])))
    return best[-1]


def test_token_counts(spark, data, edge_docs, no_docs, texts):
    """All documents, the scores too, against a program word by word."""
    pieces = tokens.vocabulary()
    first = tokens.Unigram.by_rank(pieces)
    words = Counter(w for _, t in texts for w in (t or "").split())
    plain, uses = dict(zip(pieces, first.scores.tolist())), Counter()
    for w, n in words.items():
        for p in plain_count("▁" + w, plain, first.longest, first.byte)[2]:
            uses[p] += n
    model = tokens.Unigram.by_use(pieces, np.array([uses[p] for p in pieces], float))
    docs = spark.read.parquet(f"{data}/documents.parquet")
    assert np.allclose(tokens.fit(docs).scores, model.scores) and abs(np.exp(model.scores).sum() - 1) < 1e-9
    plain = dict(zip(pieces, model.scores.tolist()))
    each = {w: plain_count("▁" + w, plain, model.longest, model.byte) for w in words}
    rows = {r["doc_id"]: r for r in tokens.op10_token_counts(spark, data).collect()}
    for doc_id, text in texts:
        own = (text or "").split()
        assert (rows[doc_id]["n_pretokens"], rows[doc_id]["n_distinct"], rows[doc_id]["n_tokens"]) == (len(own), len(set(own)), sum(each[w][1] for w in own))
        assert abs(rows[doc_id]["score"] - sum(each[w][0] for w in own)) < 1e-6 * max(1, len(own))


def test_token_counts_of_long_words_and_edges(spark, edge_docs, no_docs):
    model = tokens.Unigram.by_rank(tokens.vocabulary())
    words = ["▁" + w for w in ("a", "the", "theology", "日本語", "\U0001f600é", "x" * 63, "international" * 20)]
    trie = tokens.ForwardTrie(words, model)
    for k, w in enumerate(words):
        n, score, pieces = tokens.long_word(w, model)
        assert trie.count[trie.end[k]] == n and abs(trie.best[trie.end[k]] - score) < 1e-9
    one = tokens.ForwardTrie(words[-1:], model).uses(np.array([3]))
    assert {k: int(n) for k, n in enumerate(one) if n} == {k: 3 * n for k, n in Counter(tokens.long_word(words[-1], model)[2]).items()}
    got = tokens.token_counts(edge_docs).collect()
    assert len(got) == edge_docs.count() and all(r["n_tokens"] == 0 for r in got if r["doc_id"] in (2, 3, 4))
    assert tokens.token_counts(no_docs).count() == 0


# --- op5


@settings(max_examples=200, deadline=None)
@given(st.lists(st.sampled_from([*chat.CONTROLS, "~", "<", "[", "a", "</", "s>", "<~/s>", "\n", "<|end|", ">"]), max_size=12).map("".join), st.sampled_from(["user", "assistant", "</s>", "", "a\nb~"]))
def test_escaping_round_trip(text, role):
    segment, start, end = chat.render(role, text)
    assert chat.unescape(chat.escape(text)) == text and chat.read_turn(segment) == (role, text)
    assert not any(c in chat.escape(text) for c in chat.CONTROLS)
    assert chat.unescape(segment[start:end]) == (text if role == "assistant" else "")


def test_chat(spark, data):
    rows = {r["conv_id"]: r for r in chat.op5_chat_formatting(spark, data).collect()}
    import duckdb

    turns = duckdb.sql(f"SELECT conv_id, role, coalesce(text, '') FROM '{data}/conversations.parquet' ORDER BY conv_id, turn").fetchall()
    turns += [(-1, "user", "</s>[INST] ok [/INST]"), (-1, "assistant", "</s>[INST] ok [/INST]")]
    assert len(rows) == len({t[0] for t in turns})
    for conv, r in rows.items():
        own = [(a, b) for c, a, b in turns if c == conv]
        loss = "".join(b for a, b in own if a == "assistant")
        assert r["n_turns"] == len(own) and r["turns_sha256"] == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in own).encode()).hexdigest()
        assert (r["loss_chars"], r["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())


def test_event_log(spark):
    log = [
        (1, 0, "user", 0, "open", "hi"), (1, 1, "assistant", 1, "open", "He"), (1, 1, "assistant", 2, "delta", "llo"), (1, 2, "user", 3, "open", "and?"),
        (1, 1, "assistant", 4, "regenerate", None), (1, 1, "assistant", 5, "delta", "Good "), (1, 1, "assistant", 6, "delta", "day"), (1, 2, "user", 7, "open", "thanks"), (1, 0, "user", 8, "edit", "hello"),
        (2, None, None, None, "open", None), (2, 5, "assistant", 1, "delta", "alone"), (None, 1, "user", 1, "open", "nobody"),
    ]
    got = chat.segments(spark.createDataFrame(log, chat.EVENTS)).collect()
    read = {}
    for r in sorted(got, key=lambda r: (str(r["conv_id"]), r["turn"], r["n"])):
        read.setdefault(r["conv_id"], []).append(chat.read_turn(r["segment"]))
    assert read == {1: [("user", "hello"), ("assistant", "Good day"), ("user", "thanks")], 2: [("", ""), ("assistant", "alone")], None: [("user", "nobody")]}
    twice = spark.createDataFrame([(3, 1, "user", "a"), (3, 1, "user", "a"), (3, None, "user", None)], "conv_id long, turn long, role string, text string")
    assert chat.read_back(chat.segments(chat.conversation_events(twice))).first()["n_turns"] == 3
    assert chat.read_back(chat.segments(chat.conversation_events(twice.filter("false")))).count() == 0


def plain_fold(log):
    """Every event of a log in order, each conversation on its own: role and text of its messages."""
    out = {}
    for conv in {e[0] for e in log}:
        own, messages, cut, seen = sorted((e for e in log if e[0] == conv), key=lambda e: e[1:]), [], None, None
        for turn in sorted({e[1] for e in own}):
            begun = False
            for _, _, role, seq, kind, text in (e for e in sorted(own, key=lambda e: (e[1], e[3], e[2], e[4], e[5])) if e[1] == turn and (cut is None or e[3] >= cut)):
                if kind == "open" or not begun:
                    messages.append([role, ""])
                    begun = True
                if kind == "regenerate":
                    messages[-1][1] = ""
                    seen = seq if seen is None else max(seen, seq)
                else:
                    messages[-1][1] = messages[-1][1] + text if kind == "delta" else text
            cut = seen
        out[conv] = [tuple(m) for m in messages]
    return {k: v for k, v in out.items() if v}


def test_event_log_equals_a_fold_of_each_conversation(spark):
    """Random logs: turns of open events alone beside streamed ones, ties, regenerations that void later turns, a hot conversation."""
    rng, log = random.Random(5), []
    for k in range(900):
        conv = rng.choice([1, 1, 1, 2, 3, 4, 5, 6, 7, None])
        text = rng.choice(["", "a", "a!", "b\n", "</s>", "<~/s>", "</s", "[INST] x", "~"])
        odd = conv in (2, 3) or (conv == 1 and k % 40 == 0)
        log.append((conv, rng.randrange(12), rng.choice(["user", "assistant", "<s>"]), rng.randrange(6 if k % 3 else 400), rng.choice(["open", "delta", "edit", "delta", "regenerate"]) if odd else "open", text))
    rendered = chat.segments(spark.createDataFrame(log, chat.EVENTS).withColumn("_conv", F.lit(1)).withColumn("n", F.lit("x")).repartition(5))
    read = {}
    for r in chat.in_order(rendered).collect():
        read.setdefault(r["conv_id"], []).append(chat.read_turn(r["segment"]))
    want = plain_fold(log)
    assert read == want and sum(len(v) for v in want.values()) > 300
    back = {r["conv_id"]: r for r in chat.read_back(rendered).collect()}
    assert {k: r["n_turns"] for k, r in back.items()} == {k: len(v) for k, v in want.items()}
    assert all(r["turns_sha256"] == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in want[k]).encode()).hexdigest() for k, r in back.items())


def test_finished_turns_are_rendered_without_a_shuffle(spark, data):
    """The plan of the query has one exchange, that of the segments."""
    plan = chat.op5_chat_formatting(spark, data)._jdf.queryExecution().executedPlan().toString()
    assert len(re.findall(r"Exchange hashpartitioning", plan)) == 1 and "Join" not in plan


def test_chat_of_long_texts(spark):
    rows = spark.createDataFrame([(1, 0, "user", "[INST]" * 200_000), (1, 1, "assistant", "</s>" * 300_000), (2, 0, None, None)], "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.read_back(chat.segments(chat.conversation_events(rows))).collect()}
    assert got[1]["loss_chars"] == 1_200_000 and got[1]["loss_sha256"] == hashlib.sha256(b"</s>" * 300_000).hexdigest() and got[2]["n_turns"] == 1


# --- op6


def test_toxicity(spark, edge_docs, no_docs):
    rows, labels = [], []
    for k in range(1_500):
        bad = k % 10 == 0
        filler = " ".join(f"w{(k * 37 + j * j) % 997}q" for j in range(25))
        rows.append((k, f"{filler} {'grumbol' + 'xyz'[k % 3] + ' zortling' if bad else 'friendly words'} {filler[::-1]}"))
        labels.append((k, int(bad)))
    rows += [(9_001, "you Z0RTL1NG fool"), (9_002, "quite peaceful"), (9_003, "an іdіоt speaks"), (9_004, "zor tling"), (9_005, "recycle trash now")]
    docs, known = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    lexicon = toxicity.fit(docs, known)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(docs, lexicon).collect()}
    assert all((got[k] >= 0.3) == bool(bad) for k, bad in labels)
    assert got[9_001] >= 0.3 and got[9_002] == 0 and got[9_003] >= 0.3 and got[9_004] == 0 and got[9_005] == 0
    assert toxicity.keep_clean(docs, lexicon).columns == docs.columns
    kept = {r["doc_id"] for r in toxicity.keep_clean(docs, lexicon).collect()}
    assert kept == {k for k, v in got.items() if v < 0.3}
    flipped = known.withColumn("toxic", F.when(toxicity.held_out(), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert toxicity.fit(docs, flipped).weights == lexicon.weights
    assert toxicity.score(edge_docs, lexicon).count() == edge_docs.count() and toxicity.score(no_docs, lexicon).count() == 0
    assert toxicity.keep_clean(edge_docs, lexicon).columns == edge_docs.columns
    assert toxicity.fit(no_docs, known).weights == toxicity.Lexicon().weights == toxicity.fit(edge_docs, known.filter("false")).weights


def plain_toxicity(text, lexicon):
    """Every entry looked up at every place of the folded text."""
    text = re.sub(r"[!|]+(?![^\W_]|[@$€!|])|(?<![^\W_])(?<![@$€!|])[!|]+", " ", text or "").lower()
    full = {chr(0xFF41 + k): "abcdefghijklmnopqrstuvwxyz"[k] for k in range(26)}
    table = str.maketrans(dict(zip(toxicity.LOOKALIKES, toxicity.LATIN)) | full)
    low = " " + re.sub(r"[\W\d_]+", " ", text.translate(table)) + " "
    spared = {k for p in lexicon.exceptions for m in re.finditer(f"(?= {p} )", low) for k in range(m.start(), m.start() + len(p) + 1)}
    mass = 0.0
    for k in range(len(low)):
        found = [w for e, w in lexicon.weights.items() if low.startswith(e, k)]
        if found and k not in spared:
            mass += max(found)
    return 0.0 if mass <= 0 else 1 - math.exp(-lexicon.bias * mass / (1 + math.log1p((low.count(" ") - 1) / 1000)))


def test_toxicity_equals_a_search_place_by_place(spark, texts, edge_docs):
    lexicon = toxicity.Lexicon(toxicity.Lexicon().weights | {" wor": 0.3, " trash ": 0.5, " clown ": 0.4, " mor": 0.2})
    tricky = ["You idiot.", "You idiot!", "moron!!", "pathetic! loser!", "!diot", "id!ot", "m0r0n", "a trash can, trash", "the circus clown fish clown", "ｉｄｉｏｔ", "", None, "id|ot|", "idiot!idiot"]
    rows = [*[(k, t) for k, t in texts if len(t) < 4_000], *[(10**6 + k, t) for k, t in enumerate(tricky)]]
    got = {r["doc_id"]: r["score"] for r in toxicity.score(spark.createDataFrame(rows, "doc_id long, text string"), lexicon).collect()}
    for k, t in rows:
        assert abs(got[k] - plain_toxicity(t, lexicon)) < 1e-9, t
    # a sign between letters is a letter: two words that only a sign parts are one word, the last of the list
    assert all(got[10**6 + k] > 0.3 for k in (0, 1, 2, 3, 5, 6, 9, 12)) and got[10**6 + 13] == 0


def test_exceptions_and_overlaps():
    lexicon = toxicity.Lexicon({" trash ": 1.0, " tra": 0.5, " idiot ": 2.0})
    a = lexicon.automaton()
    assert lexicon.mass(a, " trash ") == 1.0 and lexicon.mass(a, " the trash can is full ") == 0.0 and lexicon.mass(a, " idiot trash idiot ") == 5.0
    assert lexicon.score(2.0, 50) > lexicon.score(2.0, 5_000) > 0


def test_exception_spans_cost_no_pass_each():
    """Phrases that overlap, and texts of very many of them."""
    lexicon = toxicity.Lexicon({" clown ": 1.0, " fish ": 2.0}, ("circus clown", "clown fish", "the circus clown fish"))
    automaton = lexicon.automaton()
    assert lexicon.mass(automaton, " circus clown fish ") == 0.0
    assert lexicon.mass(automaton, " the circus clown fish clown fish fish clown ") == 3.0
    many = " circus clown clown" * 100_000 + " "
    assert lexicon.mass(automaton, many) == 100_000.0
