"""Toxicity scores by a factorization machine over hashed terms.

A text's terms are its distinct words and the distinct beginnings, of four to seven
bytes, of its longer words, as 64-bit hashes. The machine adds a weight for each term
and, for each pair of terms, the product of two short vectors, so that a pair
such as an insult and a group's name can count for more than its parts.

It is trained on a sample of labelled rows; every row is scored, on its whole text. What bounds the training are parameters:
at most ``sample_rows`` labelled ids, one text for each (of several the one of least md5), at most ``ROW_TERMS`` terms of a text (those of least hash), and of
the terms that ``least_seen`` of these rows hold and whose shares in toxic and other rows differ by ``least_z`` standard errors, the
``most_terms`` that differ most. Rows whose
``crc32(doc_id as text) mod 5`` is 0 are held out: their labels are never read.
A null ``doc_id`` counts as the empty text there (remainder 0, held out), a null text
as empty; null labels and labels of unknown rows are left out. An empty text
gets the machine's constant. Without labelled rows the score is 0, and where all
of them have one label it is that label's share. Repeated rows get equal scores.
"""

from __future__ import annotations

import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum
from .common import shipped, text_of

shipped(textnum)
shipped(sys.modules[__name__])

BEGINNINGS = (4, 5, 6, 7)
SAMPLE_ROWS, ROW_TERMS = 6000, 1 << 16


def fold(doc_id="doc_id"):
    """0 for held-out rows, else 1 to 4."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % 5


def terms(raw: np.ndarray, offsets: np.ndarray):
    """(text index, hash) of all words and word beginnings, repeats included."""
    docs, hashes, start, end = textnum.words(raw, offsets)
    table, odd = textnum._Tables.get()["value"], textnum.powers(0xC2B2AE3D27D4EB4F, max(BEGINNINGS) + 1)[1:]
    all_docs, all_hashes = [docs], [hashes]
    long = np.flatnonzero(end - start > min(BEGINNINGS))
    begun = np.zeros(len(long), dtype=np.uint64)
    for i in range(max(BEGINNINGS)):
        if i in BEGINNINGS:  # the words that are longer than i bytes
            keep = end[long] - start[long] > i
            long, begun = long[keep], begun[keep]
            all_docs.append(docs[long])
            all_hashes.append(textnum.mix(begun + np.uint64(77 + i)))
        begun += table[raw[np.minimum(start[long] + i, len(raw) - 1)]] * odd[i]
    keep = end[long] - start[long] > max(BEGINNINGS)
    all_docs.append(docs[long[keep]])
    all_hashes.append(textnum.mix(begun[keep] + np.uint64(77 + max(BEGINNINGS))))
    return np.concatenate(all_docs), np.concatenate(all_hashes)


def _distinct_terms(batches):
    for batch in batches:
        raw, off = textnum.text_bytes(batch.column("text"))
        out = [np.zeros(0, np.int64)] * batch.num_rows
        for a, b in textnum.pieces(off, 4 * textnum.BLOCK):
            d, h = terms(raw[off[a] : off[b]], off[a : b + 1] - off[a])
            order = np.argsort(d, kind="stable")
            cut = np.searchsorted(d[order], np.arange(b - a + 1))
            for i in range(b - a):
                out[a + i] = np.unique(h[order[cut[i] : cut[i + 1]]])[:ROW_TERMS].view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column("toxic"), pa.array(out, pa.list_(pa.int64()))], ["toxic", "terms"])


class Machine:
    """Weights of the chosen terms; ``score`` needs only arrays, so that it can be sent to executors."""

    def __init__(self, hashes, bias, weight, factor):
        self.hashes, self.bias, self.weight, self.factor = hashes, bias, weight, factor

    def score(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        n = len(offsets) - 1
        out = np.full(n, self.bias, dtype=np.float64)
        if len(self.hashes) and n:
            d, h = terms(raw, offsets)
            at = np.searchsorted(self.hashes, h)
            at[at == len(self.hashes)] = 0
            hit = np.flatnonzero(self.hashes[at] == h)
            pair = np.unique(d[hit] * len(self.hashes) + at[hit])
            d, at = pair // len(self.hashes), pair % len(self.hashes)
            out += np.bincount(d, self.weight[at], n)
            for f in range(self.factor.shape[1]):
                v = self.factor[at, f]
                out += 0.5 * (np.bincount(d, v, n) ** 2 - np.bincount(d, v * v, n))
        return 1.0 / (1.0 + np.exp(-np.clip(out, -40, 40)))


def fit(rows: list[tuple[int, np.ndarray]], most_terms: int = 1024, least_seen: int = 3, least_z: float = 3.0, factors: int = 4, rounds: int = 500, rate: float = 0.05, shrink: float = 2e-5, seed: int = 7) -> Machine:
    """A machine from (label, distinct term hashes) rows, by full-batch adaptive gradient steps."""
    y = np.array([r[0] for r in rows], dtype=np.float64)
    none = (np.zeros(0, np.uint64), np.zeros(0), np.zeros((0, factors)))
    if not len(y):
        return Machine(none[0], -40.0, *none[1:])
    share = y.mean()
    if share in (0.0, 1.0):
        return Machine(none[0], 40.0 if share else -40.0, *none[1:])
    flat = np.concatenate([r[1] for r in rows]).view(np.uint64) if len(rows) else none[0]
    owner = np.repeat(np.arange(len(rows)), [len(r[1]) for r in rows])
    known, inverse = np.unique(flat, return_inverse=True)
    seen = np.bincount(inverse, minlength=len(known))
    toxic = np.bincount(inverse, y[owner], len(known))
    p1, p0, p = toxic / y.sum(), (seen - toxic) / (len(y) - y.sum()), seen / len(y)
    z = (p1 - p0) / np.sqrt(np.maximum(p * (1 - p), 1e-12) * (1 / y.sum() + 1 / (len(y) - y.sum())))
    z[seen < least_seen] = 0
    chosen = np.argsort(-np.abs(z), kind="stable")[:most_terms]
    chosen = np.sort(chosen[np.abs(z[chosen]) >= least_z])
    if not len(chosen):
        return Machine(none[0], float(np.log(share / (1 - share))), *none[1:])
    place = np.full(len(known), -1)
    place[chosen] = np.arange(len(chosen))
    x = np.zeros((len(rows), len(chosen)), dtype=np.float32)
    hit = place[inverse] >= 0
    x[owner[hit], place[inverse][hit]] = 1.0
    rng = np.random.default_rng(seed)
    params = [np.array([np.log(share / (1 - share))]), np.zeros(len(chosen)), rng.normal(0, 0.01, (len(chosen), factors))]
    moment = [(np.zeros_like(q), np.zeros_like(q)) for q in params]
    for t in range(1, rounds + 1):
        b, w, v = params
        v32 = v.astype(np.float32)
        inner = x @ v32
        raw = b[0] + x @ w.astype(np.float32) + 0.5 * ((inner**2).sum(1) - x @ (v32**2).sum(1))
        gap = (1.0 / (1.0 + np.exp(-np.clip(raw, -40, 40))) - y) / len(y)
        g = gap.astype(np.float32)
        grads = [np.array([gap.sum()]), x.T @ g + shrink * w, x.T @ (g[:, None] * inner) - v * (x.T @ g)[:, None] + shrink * v]
        for q, d, (m1, m2) in zip(params, grads, moment, strict=True):
            m1 += 0.1 * (d - m1)
            m2 += 0.01 * (d * d - m2)
            q -= rate * (m1 / (1 - 0.9**t)) / (np.sqrt(m2 / (1 - 0.99**t)) + 1e-8)
    return Machine(known[chosen], float(params[0][0]), params[1], params[2])


def train(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS, **how) -> Machine:
    """A machine from at most ``sample_rows`` labelled rows of the training folds, drawn by a hash of the id."""
    marked = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).filter(F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1) & (fold() != 0))
    marked = marked.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    marked = marked.orderBy(F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 30)), "doc_id").limit(sample_rows)
    texts = docs.select("doc_id", text_of().alias("text")).join(F.broadcast(marked), "doc_id")
    texts = texts.groupBy("doc_id").agg(F.max("toxic").alias("toxic"), F.min_by("text", F.md5("text")).alias("text"))
    rows = texts.select("text", "toxic").mapInArrow(textnum.tidy(_distinct_terms), "toxic int, terms array<bigint>").toArrow()
    found = [(y, t.values.to_numpy(zero_copy_only=False)) for y, t in zip(rows["toxic"].to_pylist(), rows["terms"], strict=True)]
    return fit(sorted(found, key=lambda r: (r[0], len(r[1]), r[1][:4].tolist())), **how)


def scorer(machine: Machine):
    """A column function: text to score."""

    @F.arrow_udf("double")
    def score(text: pa.Array) -> pa.Array:
        raw, off = textnum.text_bytes(text)
        parts = [machine.score(raw[off[a] : off[b]], off[a : b + 1] - off[a]) for a, b in textnum.pieces(off, 4 * textnum.BLOCK)]
        textnum.trim()
        return pa.array(np.concatenate(parts) if parts else np.zeros(0))

    return score


def score_documents(docs: DataFrame, labels: DataFrame, **how) -> DataFrame:
    """doc_id, held_out, score and predicted for every row of ``docs``."""
    machine = train(docs, labels, **how)
    scored = docs.select("doc_id", (fold() == 0).alias("held_out"), scorer(machine)(text_of()).alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def drop_toxic(docs: DataFrame, labels: DataFrame, limit: float = 0.5, **how) -> DataFrame:
    """The rows of ``docs``, with all their columns, whose score is under ``limit``."""
    return docs.filter(scorer(train(docs, labels, **how))(text_of()) < limit)
