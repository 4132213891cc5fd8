"""Toxicity by multiple-instance learning: sentences are the instances, documents the bags that carry the labels.

A sentence scores sigmoid(bias + sum of the weights of its distinct words); a document scores the noisy-or of its
sentences, 1 - prod(1 - s). Both are trained together from document labels by batch gradient steps (AdaGrad, L2) on the
likelihood of the labels, so no sentence is ever labelled; afterwards the sentences with a high score are the offending
ones. Words enter if their presence differs between the two labels (chi-square over the sample's documents).

Training takes a bounded sample of labelled rows: at most `most` documents of each label, in hash order of doc_id. Which
words differ is counted by all tasks; one task then trains on the chosen words (at most `features`) of each sentence, never on
texts, and sentences without any such word count as one with a multiplicity. What comes back is one weight per chosen word.
Scoring covers every whole text in one scan without shuffle. Labels, lang, source and doc_id are no inputs of a score.

Defined results: null text is empty; a text without words scores 0; a document labelled more than once counts as toxic
if any of its labels is; null labels and labels without a document are ignored;
of rows with one doc_id the least text is the one that is learnt from; without both labels every score is 0; repeated rows score
alike; an empty table gives no rows; other columns are passed on.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubefind.llm.shared import PrefixHash, as_bytes, raw_bytes, small_batches, stored

PREFIX = 5
_WORD = np.zeros(256, bool)
_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_STOP = np.zeros(256, bool)
_STOP[[ord(c) for c in ".!?\n"]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def sentence_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(feature hash, sentence number, row, byte start in row, byte end in row); every word of the buffer has two
    features in a row, the word and its first PREFIX bytes (inflected forms share them)."""
    data, at = raw_bytes(texts)
    word = _WORD[data]
    edge = np.ones(len(data) + 1, bool)
    edge[1:-1] = ~word[:-1]
    edge[at] = True
    starts = np.flatnonzero(word & edge[:-1])
    edge = np.ones(len(data) + 1, bool)
    edge[:-1] = ~word
    edge[at] = True
    ends = np.flatnonzero(word & edge[1:]) + 1
    stops = _STOP[data].astype(np.int64)
    begins = np.zeros(len(data) + 1, np.int64)
    begins[at] = 1  # a row starts a sentence
    number = (np.concatenate(([0], np.cumsum(stops))) + np.cumsum(begins))[starts]
    row = np.searchsorted(at, starts, "right") - 1
    hashes = PrefixHash(_LOWER[data], seed=3)
    both = np.stack([hashes.of(starts, ends), hashes.of(starts, np.minimum(ends, starts + PREFIX)) ^ np.uint64(1)], axis=1).ravel()
    return both, *(np.repeat(x, 2) for x in (number, row, starts - at[row], ends - at[row]))


def _distinct(words: np.ndarray, number: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (sentence, word) pairs: words, sentence index from 0, and of each sentence its row and first word."""
    sentence = np.cumsum(np.concatenate(([False], number[1:] != number[:-1]))) if len(number) else number
    order = np.lexsort((words, sentence))
    w, s = words[order], sentence[order]
    new = np.concatenate(([True], (w[1:] != w[:-1]) | (s[1:] != s[:-1]))) if len(w) else np.empty(0, bool)
    first = np.flatnonzero(np.concatenate(([True], sentence[1:] != sentence[:-1]))) if len(sentence) else np.empty(0, np.int64)
    return w[new], s[new], row[first], first


def _presence(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """feature, documents that have it, toxic ones among these."""
    for batch in small_batches(batches, "text"):
        positive = batch.column("toxic").to_numpy() == 1
        words, _, row, _, _ = sentence_words(batch.column("text"))
        if len(words):
            _, first = np.unique(words * np.uint64(0x9E3779B97F4A7C15) + row.astype(np.uint64), return_index=True)
            vocab, back = np.unique(words[first], return_inverse=True)
            seen, bad = np.bincount(back, minlength=len(vocab)), np.bincount(back, weights=positive[row[first]], minlength=len(vocab))
            yield pa.RecordBatch.from_arrays([pa.array(vocab.view(np.int64)), pa.array(seen.astype(np.int64)), pa.array(bad.astype(np.int64))], names=["feature", "seen", "bad"])


def _instances(vocab: np.ndarray):
    """Of each document: its label, the chosen words of its sentences (as places in vocab, and the sentence's number), and
    how many sentences have none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches, "text"):
            words, number, row, _, _ = sentence_words(batch.column("text"))
            w, which, owner, _ = _distinct(words, number, row)
            place = np.minimum(np.searchsorted(vocab, w), len(vocab) - 1)
            keep = vocab[place] == w
            place, which = place[keep], which[keep]
            n = batch.num_rows
            ends = np.searchsorted(owner[which], np.arange(n + 1)).astype(np.int32)
            used = np.bincount(owner[np.unique(which)], minlength=n)
            lists = [pa.ListArray.from_arrays(pa.array(ends), pa.array(x.astype(np.int32))) for x in (place, which)]
            plain = (np.bincount(owner, minlength=n) - used).astype(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), *lists, pa.array(plain)], names=["doc_id", "toxic", "places", "sentences", "plain"])

    return run


def fit(positive: np.ndarray, place: np.ndarray, s: np.ndarray, owner: np.ndarray, times: np.ndarray, features: int, rounds: int = 600) -> tuple[np.ndarray, float]:
    """(weights, bias). positive: of each document; place, s: chosen words and the sentence that has them; owner, times: of each
    sentence its document and how often it counts."""
    n, sentences = len(positive), len(owner)
    weights, bias = np.zeros(features), -9.0
    speed, speed_b = np.full(features, 1e-6), 1e-6
    for _ in range(rounds):
        z = np.clip(bias + np.bincount(s, weights=weights[place], minlength=sentences), -30, 30)
        p = 1 / (1 + np.exp(-z))
        none = np.exp(np.bincount(owner, weights=times * np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=n))  # no sentence is toxic
        slope = np.where(positive, -none / np.maximum(1 - none, 1e-6), 1.0)[owner] * p
        step = np.bincount(place, weights=slope[s], minlength=features) + 3e-3 * weights
        step_b = (slope * times).sum() + 3e-3 * (bias + 9)
        speed += step**2
        speed_b += step_b**2
        weights -= 0.8 * step / np.sqrt(speed)
        bias -= 0.3 * step_b / np.sqrt(speed_b)
    return weights, float(bias)


def _train(vocab: np.ndarray, rounds: int):
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("doc_id").combine_chunks()
        counts = np.array([len(x) for x in table.column("places")], np.int64)
        place, which = (table.column(c).combine_chunks().flatten().to_numpy() for c in ("places", "sentences"))
        doc = np.repeat(np.arange(len(counts)), counts)
        new = np.concatenate(([True], (doc[1:] != doc[:-1]) | (which[1:] != which[:-1]))) if len(doc) else np.empty(0, bool)
        s, owner = np.cumsum(new) - 1, doc[new]
        owner, times = np.concatenate((owner, np.arange(len(counts)))), np.concatenate((np.ones(len(owner)), table.column("plain").to_numpy()))
        weights, bias = fit(table.column("toxic").to_numpy() == 1, place, s, owner, times, len(vocab), rounds)
        return pa.table({"weights": pa.array([weights.tobytes()], pa.binary()), "bias": [bias]})

    return run


NONE = (b"", b"", -30.0)


def train(docs: DataFrame, labels: DataFrame, most: int = 2000, features: int = 4096, rounds: int = 600) -> tuple[bytes, bytes, float]:
    """(word hashes in order, their weights, bias). docs: doc_id, text; labels: doc_id, toxic (0 or 1). At most `most` documents
    of each label are used."""
    marked = labels.where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    sides = [marked.where(f"toxic = {y}").orderBy(F.xxhash64("doc_id"), "doc_id").limit(most) for y in (0, 1)]
    chosen = sides[0].unionByName(sides[1])  # at most 2 * most rows
    texts = docs.select("doc_id", as_bytes().alias("text")).join(F.broadcast(chosen), "doc_id")
    sample = stored(texts.groupBy("doc_id", "toxic").agg(F.min("text").alias("text")), "toxicity-sample")
    n, n_bad = sample.agg(F.count("*"), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    if not n_bad or n_bad == n:
        return NONE
    found = stored(sample.mapInArrow(_presence, "feature long, seen long, bad long").groupBy("feature").agg(F.sum("seen").alias("seen"), F.sum("bad").alias("bad")), "toxicity-words")
    known = found.count()
    expected = F.col("seen") * (n_bad / n)
    chi = F.pow(F.col("bad") - expected, 2) / F.greatest(expected * (1 - n_bad / n) * (1 - F.col("seen") / n), F.lit(1e-9))
    differ = found.withColumn("chi", chi).where((F.col("seen") >= 3) & (F.col("chi") > 2 * float(np.log(max(2, known))) + 5))
    vocab = np.sort(np.array([r.feature for r in differ.orderBy(F.desc("chi"), "feature").limit(features).collect()], np.int64).view(np.uint64))
    if not len(vocab):
        return NONE
    rows = sample.mapInArrow(_instances(vocab), f"doc_id {sample.schema['doc_id'].dataType.simpleString()}, toxic int, places array<int>, sentences array<int>, plain long")
    run = _train(vocab, rounds)
    made = rows.groupBy(F.lit(0).alias("one")).applyInArrow(lambda t: run(t.drop_columns(["one"]) if "one" in t.column_names else t), "weights binary, bias double").first()
    return vocab.tobytes(), bytes(made.weights), made.bias


SENTENCES = "array<struct<start:long,end:long,score:double>>"
_SENTENCE_TYPE = pa.list_(pa.struct([pa.field("start", pa.int64()), pa.field("end", pa.int64()), pa.field("score", pa.float64())]))


def _score(model: tuple[bytes, bytes, float], locate: float, column: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, weights, bias = np.frombuffer(model[0], np.uint64), np.frombuffer(model[1]), model[2]
        for batch in small_batches(batches, column, 2 << 20):
            n = batch.num_rows
            words, number, row, start, end = sentence_words(batch.column(column).cast(pa.binary()))
            if len(vocab) and len(words):
                place = np.minimum(np.searchsorted(vocab, words), len(vocab) - 1)
                hit = vocab[place] == words
                sentence = np.cumsum(np.concatenate(([False], number[1:] != number[:-1])))
                first = np.flatnonzero(np.concatenate(([True], number[1:] != number[:-1])))
                last = np.append(first[1:], len(words)) - 1
                pairs = np.unique(sentence[hit] * np.int64(len(vocab)) + place[hit])
                z = bias + np.bincount(pairs // len(vocab), weights=weights[pairs % len(vocab)], minlength=len(first))
                p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
                owner = row[first]
                score = -np.expm1(np.bincount(owner, weights=np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=n))
                worst = np.flatnonzero(p >= locate)
                at = np.searchsorted(owner[worst], np.arange(n + 1))
                spans = pa.StructArray.from_arrays([pa.array(start[first[worst]]), pa.array(end[last[worst]]), pa.array(p[worst])], names=["start", "end", "score"])
            else:
                score, at = np.zeros(n), np.zeros(n + 1, np.int64)
                spans = pa.StructArray.from_arrays([pa.array([], pa.int64()), pa.array([], pa.int64()), pa.array([], pa.float64())], names=["start", "end", "score"])
            found = pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), spans).cast(_SENTENCE_TYPE)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score), found], names=[*batch.schema.names, "toxic_score", "sentences"])

    return run


def score(docs: DataFrame, model: tuple[bytes, bytes, float], locate: float = 0.5, column: str = "text") -> DataFrame:
    """The columns of docs, then toxic_score and sentences (byte range and score of those scoring `locate` or more)."""
    columns = [f"c{i}" for i in range(len(docs.columns))]
    plain = docs.toDF(*columns)
    out = plain.mapInArrow(_score(model, locate, columns[docs.columns.index(column)]), ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in plain.schema), "toxic_score double", f"sentences {SENTENCES}"]))
    return out.select(*(F.col(c).alias(n) for c, n in zip(columns, docs.columns)), "toxic_score", "sentences")
