"""Quality classifier: learned vectors of hashed words and character n-grams, averaged a document, softmax on top.

Training is numpy stochastic gradient descent in one task over a bounded sample of labelled documents
(MAX_TRAIN rows, one a doc_id); what reaches the task is hashed feature counts, BUCKETS entries a document at most
by construction of the hash space, and the driver gets the weights. A document's score needs only each feature's vector times the softmax weights, so scoring
gathers one number a feature, vectorised over the characters of the whole text.

Defined results: a null text counts as empty; an empty text has no features and gets the bias's score. Very long texts are read whole. Rows
with equal texts get equal scores. A null doc_id is never held out and never trained on; of rows that share a doc_id the smallest text is
learned from, of several labels the largest. Without usable labels of both classes every score is the
share of good labels (0.5 without any). Repeated rows are harmless; an empty table gives an empty result and a model of its labels' share; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import SPACES, WORD_BREAK, documents, map_rows

BUCKETS = 1 << 17
DIM = 12
#: Labelled documents used for fitting, chosen by lowest hash of doc_id.
MAX_TRAIN = 5000
EPOCHS, RATE, SEED = 12, 0.6, 7

_ODD = np.uint64(0x9E3779B97F4A7C15)
_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_MIX = np.uint64(0xD6E8FEB86659FD93)
_SPLIT = re.compile(WORD_BREAK)
_POW: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd constant and of its inverse modulo 2^64, grown by doubling."""
    size = 1 << max(12, (n - 1).bit_length())
    if size not in _POW:
        _POW.clear()
        with np.errstate(over="ignore"):
            _POW[size] = tuple(np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(size - 1, x, np.uint64)])) for x in (_ODD, _INV))
    return _POW[size]


def _bucket(h: np.ndarray, salt: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = (h ^ np.uint64(salt * 0x51ED27)) * _MIX
        return ((h ^ (h >> np.uint64(32))) * _MIX >> np.uint64(47)).astype(np.int64)  # 17 bits


def features(text: str | None) -> np.ndarray:
    """Bucket of every word, word pair shape and character 3- and 4-gram of the whole text."""
    raw = _SPLIT.split((text or "").strip(SPACES))
    if raw == [""]:
        return np.zeros(0, np.int64)
    a = np.frombuffer(f" {' '.join(raw)} ".encode("utf-32-le", "replace"), np.uint32)
    wide = a.astype(np.uint64)
    with np.errstate(over="ignore"):
        pos, inv = _powers(len(a))
        run = np.concatenate([np.zeros(1, np.uint64), np.cumsum((wide + np.uint64(1)) * pos[: len(a)])])
        gaps = np.flatnonzero(a == 32)
        start, end = gaps[:-1] + 1, gaps[1:]
        words = (run[end] - run[start]) * inv[start]
        two = wide[:-2] | wide[1:-1] << np.uint64(21) | wide[2:] << np.uint64(42)
        four = two[:-1] ^ wide[3:] * _ODD
        # the shape of a word: its first and last characters' classes, and whether it repeats the word before it
        kind = _CLASS[np.minimum(a, 255)]
        shape = kind[start] * np.uint64(7) + kind[np.maximum(end - 1, start)]
        again = np.concatenate([np.zeros(1, np.uint64), (words[1:] == words[:-1]).astype(np.uint64)])
        tag = shape * np.uint64(2) + again
        pair = tag[1:] * np.uint64(128) + tag[:-1]
    return np.concatenate([_bucket(words, 1), _bucket(two, 2), _bucket(four, 3), _bucket(tag, 4), _bucket(pair, 5)])


_CLASS = np.full(256, 5, np.uint64)
for _lo, _hi, _k in ((0x30, 0x3A, 1), (0x41, 0x5B, 2), (0x61, 0x7B, 3), (0x21, 0x30, 4), (0x80, 0x100, 6)):
    _CLASS[_lo:_hi] = _k


def train(rows: list[tuple[np.ndarray, np.ndarray, int]]) -> tuple[np.ndarray, float]:
    """Fit on (buckets, shares, label) rows; returns each bucket's log-odds and the bias."""
    labels = np.array([y for _, _, y in rows], dtype=np.int64)
    if len(set(labels.tolist())) < 2:
        share = float(labels.mean()) if len(labels) else 0.5
        return np.zeros(BUCKETS, np.float32), float(np.log((share + 1e-3) / (1 - share + 1e-3)))
    rng = np.random.default_rng(SEED)
    emb = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM)).astype(np.float32)
    out, bias = np.zeros((DIM, 2), np.float32), np.zeros(2, np.float32)
    out[:, 1] = rng.uniform(-1, 1, DIM)
    weight = len(labels) / (2.0 * np.bincount(labels, minlength=2))
    weight = np.sqrt(weight).astype(np.float32)  # halfway between plain and balanced classes
    for epoch in range(EPOCHS):
        rate = np.float32(RATE * (1 - epoch / EPOCHS))
        for i in rng.permutation(len(rows)):
            idx, share, y = rows[i]
            rows_of = emb.take(idx, 0)  # gathered once, changed and written back
            v = share @ rows_of
            z = v @ out + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y] -= 1.0
            g = (p * (rate * weight[y])).astype(np.float32)
            back = out @ g
            out -= np.outer(v, g)
            bias -= 0.1 * g
            rows_of -= np.outer(share * 20, back)
            emb[idx] = rows_of
    return emb @ (out[:, 1] - out[:, 0]), float(bias[1] - bias[0])


def held_out(doc_id: Column) -> Column:
    """Rows that no model may learn from: crc32 of doc_id as text leaves 1 when divided by 3."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, max_train: int = MAX_TRAIN) -> tuple[np.ndarray, float]:
    """Learn from up to max_train labelled documents that are not held out."""
    pick = labels.select(F.col("doc_id").alias("k"), F.col("quality").cast("int").alias("y")).where("y IN (0, 1) AND k IS NOT NULL").where(~held_out(F.col("k")))
    # one row a doc_id, and no more than max_train rows: small enough to broadcast whatever the corpus holds
    pick = pick.groupBy("k").agg(F.max("y").alias("y")).orderBy(F.xxhash64("k"), "k").limit(max_train)
    found = docs.select(F.col("doc_id").alias("k"), "text").join(F.broadcast(pick), "k").groupBy("k").agg(F.min(F.coalesce("text", F.lit(""))).alias("text"), F.max("y").alias("y"))

    def make():
        def work(cols):
            rows = []
            for k, text, y in zip(*cols):
                idx, n = np.unique(features(text), return_counts=True)
                rows.append((k, idx.astype(np.int32).tobytes(), (n / max(1, n.sum())).astype(np.float32).tobytes(), y))
            return rows

        return work

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        rows = sorted((x for b in held for x in zip(*(b.column(c) for c in ("k", "idx", "share", "y")))), key=lambda x: x[0].as_py())
        table, bias = train([(np.frombuffer(i.as_buffer(), np.int32), np.frombuffer(s.as_buffer(), np.float32), y.as_py()) for _, i, s, y in rows])
        del held, rows
        pa.default_memory_pool().release_unused()
        yield pa.RecordBatch.from_pydict({"weights": pa.array([np.asarray(table, np.float32).tobytes()], pa.binary()), "bias": [bias]})

    # max_train rows at most, in one task; only the weights reach the driver
    got = map_rows(found, make, "k bigint, idx binary, share binary, y int").repartition(1).mapInArrow(learn, "weights binary, bias double").first()
    if got is None:  # no rows at all
        return train([])
    return np.frombuffer(got["weights"], np.float32), got["bias"]


def score(docs: DataFrame, model: tuple[np.ndarray, float], keep: tuple[str, ...] = ("doc_id",), out: str = "score") -> DataFrame:
    """`keep` columns and the score of every document, in column `out`, which none of `keep` may be called. The model is half a megabyte and fixed in size; only texts go to Python."""
    table, bias = model

    @F.arrow_udf("double")
    def good(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in batches:
            out = np.empty(len(texts))
            for i, text in enumerate(texts):
                f = features(text.as_py())
                out[i] = bias + (float(table[f].mean()) if len(f) else 0.0)
            yield pa.array(1 / (1 + np.exp(-np.clip(out, -30, 30))))
        pa.default_memory_pool().release_unused()

    return docs.select(*keep, good("text").alias(out))


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet")
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
