"""Byte-level pair encoding on length-bucketed padded matrices.

Pieces of text that the public pattern matches are encoded separately. Pieces
that are tokens as they stand need no merges. All other new pieces of a batch
stand in padded matrices, one row each, grouped by length, whatever that is; in each round every row
merges its leftmost pair of least rank, which a hash table over pairs finds, the row is compacted, and
finished rows leave. Further pairs of that rank to the right, which do not overlap, are merged in the same round
where no pair that comes up in between ranks before them: one at a time, they
would follow each other in just that way. So rounds are bounded by the ranks
that occur, not by a piece's length.

A null text is empty: no tokens, and both digests are those of no bytes.
"""

from __future__ import annotations

import base64
import hashlib
import sys

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textnum
from .common import shipped, text_of

shipped(textnum)
shipped(sys.modules[__name__])

NEVER = np.int32(2**31 - 1)
CACHED = 200_000
CHARS = 1 << 19


class Vocabulary:
    """Ranks of tokens, the hash table of mergeable pairs, and the tokens' bytes end to end."""

    def __init__(self, tokens: list[bytes]):
        self.tokens = tokens
        rank = {t: i for i, t in enumerate(tokens)}
        left, right, made = [], [], []
        for i, t in enumerate(tokens):
            for cut in range(1, len(t)):
                a, b = rank.get(t[:cut]), rank.get(t[cut:])
                if a is not None and b is not None:
                    left.append(a)
                    right.append(b)
                    made.append(i)
        self._build(np.array(left, np.int64) << 32 | np.array(right, np.int64), np.array(made, np.int32))
        self.first = np.array([rank[bytes([i])] for i in range(256)], np.int32)
        self.blob = np.frombuffer(b"".join(tokens), np.uint8)
        self.length = np.array([len(t) for t in tokens], np.int64)
        self.begin = np.cumsum(self.length) - self.length

    def _build(self, keys, made):
        bits = max(4, int(len(keys) * 3).bit_length())
        self.shift, size = np.uint64(64 - bits), 1 << bits
        self.keys, self.made = np.full(size, -1, np.int64), np.full(size, NEVER, np.int32)
        at, left, self.probes = self._slot(keys), np.arange(len(keys)), 0
        while len(left):
            free = self.keys[at[left]] < 0
            take = left[free]
            _, one = np.unique(at[take], return_index=True)
            take = take[one]
            self.keys[at[take]], self.made[at[take]] = keys[take], made[take]
            left = np.setdiff1d(left, take, assume_unique=True)
            at[left] = (at[left] + 1) & (size - 1)
            self.probes += 1

    def _slot(self, keys):
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def merged(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair's token, or NEVER; negative ids are padding."""
        key = left.astype(np.int64) << 32 | right.astype(np.int64)
        key[(left < 0) | (right < 0)] = -2
        out, at, look = np.full(len(key), NEVER, np.int32), self._slot(key), np.flatnonzero(key >= 0)
        for _ in range(self.probes):
            there = self.keys[at[look]]
            hit = there == key[look]
            out[look[hit]] = self.made[at[look[hit]]]
            look = look[~hit & (there >= 0)]
            if not len(look):
                break
            at[look] = (at[look] + 1) & (len(self.keys) - 1)
        return out


def read_vocabulary(path: str) -> Vocabulary:
    """From a file of base64 tokens with their ranks, one a line."""
    with open(path, "rb") as f:
        ranks = {base64.b64decode(t): int(r) for t, r in map(bytes.split, f)}
    tokens = sorted(ranks, key=ranks.get)
    if [ranks[t] for t in tokens] != list(range(len(tokens))):
        raise ValueError("ranks must run from 0 without gaps")
    return Vocabulary(tokens)


def _chosen(vocabulary: Vocabulary, ids: np.ndarray, rank: np.ndarray, least: np.ndarray) -> np.ndarray:
    """Which pairs are merged in a round: each row's leftmost of least rank, and those that are bound to follow it."""
    at = rank == least[:, None]
    n, width = at.shape
    place = np.arange(width)
    leftmost = at & (place == at.argmax(axis=1)[:, None])
    many = np.flatnonzero(at.sum(axis=1) > 1)
    if not len(many):
        return leftmost
    # within a run of overlapping pairs every other one
    some = at[many]
    begun = np.where(some & ~np.c_[np.zeros((len(many), 1), bool), some[:, :-1]], place, -1)
    some &= (place - np.maximum.accumulate(begun, axis=1)) % 2 == 0
    # what a new token makes with the token left of it, new itself perhaps, and with the old one right of it
    r, i = np.nonzero(some)
    new, padded = least[many][r], np.pad(ids[many], ((0, 0), (2, 2)), constant_values=-1)
    left = np.where(np.pad(some, ((0, 0), (2, 0)))[r, i], new, padded[r, i + 1])
    early = (vocabulary.merged(left, new) < new) | (vocabulary.merged(new, padded[r, i + 4]) < new)
    fine = np.ones(len(many), bool)
    fine[r[early]] = False
    leftmost[many[fine]] = some[fine]
    return leftmost


def _compacted(x: np.ndarray, keep: np.ndarray, size: np.ndarray, empty) -> np.ndarray:
    out = np.full((len(x), int(size.max())), empty, x.dtype)
    out[np.arange(out.shape[1])[None, :] < size[:, None]] = x[keep]
    return out


def _matrix(vocabulary: Vocabulary, pieces: list[bytes]) -> list[np.ndarray]:
    """Ids of each piece; all pieces are of similar length."""
    size = np.array([len(p) for p in pieces])
    ids = np.full((len(pieces), int(size.max())), -1, np.int32)
    ids[np.arange(ids.shape[1])[None, :] < size[:, None]] = vocabulary.first[np.frombuffer(b"".join(pieces), np.uint8)]
    rank = np.full(ids.shape, NEVER, np.int32)  # of each pair, by its left end
    rank[:, :-1] = vocabulary.merged(ids[:, :-1].ravel(), ids[:, 1:].ravel()).reshape(len(ids), -1)
    out, row = [None] * len(pieces), np.arange(len(pieces))
    while True:
        least = rank.min(axis=1)
        done = least == NEVER
        if done.any():
            for r, line, n in zip(row[done], ids[done], size[done], strict=True):
                out[r] = line[:n]
            row, ids, rank, size, least = row[~done], ids[~done], rank[~done], size[~done], least[~done]
        if not len(row):
            return out
        merged = _chosen(vocabulary, ids, rank, least)
        ids = np.where(merged, least[:, None], ids)
        keep = np.arange(ids.shape[1])[None, :] < size[:, None]
        keep[:, 1:] &= ~merged[:, :-1]
        size = keep.sum(axis=1)
        ids, rank, merged = _compacted(ids, keep, size, -1), _compacted(rank, keep, size, NEVER), _compacted(merged, keep, size, False)
        # the pairs that begin or end with a new token are other pairs now
        changed = merged.copy()
        changed[:, :-1] |= merged[:, 1:]
        r, at = np.nonzero(changed)
        inside = at + 1 < ids.shape[1]
        rank[r[~inside], at[~inside]] = NEVER
        r, at = r[inside], at[inside]
        rank[r, at] = vocabulary.merged(ids[r, at], ids[r, at + 1])


def encode_pieces(vocabulary: Vocabulary, rank: dict, pieces: list[bytes]) -> list[np.ndarray]:
    """Ids of every piece: tokens as they stand, and all others from matrices by length."""
    out: list = [None] * len(pieces)
    buckets: dict[int, list[int]] = {}
    for i, p in enumerate(pieces):
        if (r := rank.get(p)) is not None:
            out[i] = np.array([r], np.int32)
        else:  # buckets a quarter wide beyond 64 bytes
            n = (len(p) + 3) // 4
            step = 1 << max(0, n.bit_length() - 4)
            buckets.setdefault(-(-n // step) * step, []).append(i)
    for size, members in buckets.items():
        step = max(1, (1 << 20) // (4 * size))
        for at in range(0, len(members), step):
            part = members[at : at + step]
            for i, ids in zip(part, _matrix(vocabulary, [pieces[j] for j in part]), strict=True):
                out[i] = ids
    return out


def decode_ids(vocabulary: Vocabulary, ids: np.ndarray) -> bytes:
    n = vocabulary.length[ids]
    total = int(n.sum())
    return vocabulary.blob[np.repeat(vocabulary.begin[ids] - (np.cumsum(n) - n), n) + np.arange(total)].tobytes() if total else b""


class Encoder:
    """Encodes texts; keeps the ids of up to ``CACHED`` pieces met before."""

    def __init__(self, vocabulary: Vocabulary, pattern: str):
        self.vocabulary, self.find = vocabulary, regex.compile(pattern).findall
        self.rank = {t: i for i, t in enumerate(vocabulary.tokens)}
        self.cache: dict[str, bytes] = {}

    def encode(self, column: pa.Array):
        """The ids of each text as little-endian 32-bit integers; few texts at once are Python strings."""
        _, offsets = textnum.text_bytes(column)
        for at, end in textnum.pieces(offsets, CHARS):
            parts = [self.find(t) for t in column.slice(at, end - at).fill_null("").to_pylist()]
            if len(self.cache) > CACHED:
                self.cache.clear()
            new = list(set().union(*parts).difference(self.cache))
            for piece, ids in zip(new, encode_pieces(self.vocabulary, self.rank, [p.encode() for p in new]), strict=True):
                self.cache[piece] = ids.astype("<u4").tobytes()
            for p in parts:
                yield b"".join(map(self.cache.__getitem__, p))
        textnum.trim()


def _session(spark: SparkSession, path: str):
    # plain arrays, which workers can read without this package; bounded by the vocabulary file, not by the data
    return spark.sparkContext.broadcast(vars(read_vocabulary(path)))


def _restored(parts: dict) -> Vocabulary:
    vocabulary = Vocabulary.__new__(Vocabulary)
    vocabulary.__dict__.update(parts)
    return vocabulary


def encoder(spark: SparkSession, path: str, pattern: str):
    """A column function: text to array<int> of ids."""
    shared = _session(spark, path)
    own: list = []

    @F.arrow_udf("array<int>")
    def encode(text: pa.Array) -> pa.Array:
        if not own:
            own.append(Encoder(_restored(shared.value), pattern))
        return pa.array([np.frombuffer(x, "<u4").astype(np.int32) for x in own[0].encode(text)], pa.list_(pa.int32()))

    return encode


def decoder(spark: SparkSession, path: str):
    """A column function: array<int> of ids to the bytes they stand for."""
    shared = _session(spark, path)

    @F.arrow_udf("binary")
    def decode(ids: pa.Array) -> pa.Array:
        vocabulary = _restored(shared.value)
        return pa.array([None if x is None else decode_ids(vocabulary, np.array(x, np.int64)) for x in ids.to_pylist()], pa.binary())

    return decode


def round_trip(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of every row; ids never leave the worker."""
    shared = _session(docs.sparkSession, path)
    own: list = []

    @F.arrow_udf("struct<n_tokens:bigint,ids_sha256:string,decoded_sha256:string>")
    def trip(text: pa.Array) -> pa.Array:
        if not own:
            own.append(Encoder(_restored(shared.value), pattern))
        out = []
        for x in own[0].encode(text):
            whole = decode_ids(own[0].vocabulary, np.frombuffer(x, "<u4"))
            out.append((len(x) // 4, hashlib.sha256(x).hexdigest(), hashlib.sha256(whole).hexdigest()))
        n, ids, whole = zip(*out, strict=True) if out else ((), (), ())
        return pa.StructArray.from_arrays([pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(whole, pa.string())], ["n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", trip(text_of()).alias("made")).select("doc_id", "made.*")
