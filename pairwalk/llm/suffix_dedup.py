"""Removal of repeated byte strings by interval expansion on a Burrows-Wheeler transform.

Every byte goes that lies in a ``length``-byte string which also starts anywhere else, in
the same text or another. Matches never cross texts, overlaps count, and strings are
judged on the input.

The work is cut into independent parts by content. Each window of ``length`` bytes has a
key, the least hash of the ``ANCHOR``-byte strings in it; equal windows have equal keys, and
neighbouring windows mostly share theirs. A longest run of windows with one key is a
piece. Pieces whose key occurs once hold no repeated window. Equal pieces (by two 64-bit
hashes) are counted and kept once. For keys with several different pieces, the pieces'
bytes meet in one task with those of other keys; there a suffix array and its
Burrows-Wheeler transform are built, and intervals of equal prefixes are extended backwards,
breadth first. This finds common-prefix values in increasing order and
stops at ``length``: rows of the suffix array whose value is still unknown then are
the repeated windows.

A key whose different pieces hold over ``BOUND`` bytes does not meet in one task, so a task's bytes have a bound
whatever repeats. Its windows are counted by two 64-bit hashes instead, summed before they are dealt out, and only those windows
whose bytes beside the key another piece shares.

A null text is empty. Texts shorter than ``length`` lose nothing. Repeated rows are
copies of each other, so all their windows repeat. Null ids are kept and get rows of their own.
"""

from __future__ import annotations

import hashlib
import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum
from .common import shipped, text_of, written

shipped(textnum)
shipped(sys.modules[__name__])

LENGTH = 400
ANCHOR = 128
BOUND = 1 << 20  # bytes of a key's pieces in one task
REACHES = (8, 24, 64, 136)  # bytes beside a common key's string
CHUNK = 1 << 20  # bytes of texts or pieces in work at once
_B1, _B2 = 0x9E3779B97F4A7C15, 0xD1342543DE82EF95


class _Sums:
    """Running sums from which the hash of any substring follows."""

    up: dict = {}

    def __init__(self, raw: np.ndarray, base: int):
        n = len(raw)
        size = max(n + 1, CHUNK + 2)
        if self.up.get(base, (np.zeros(0),))[0].size < n + 1:
            self.up[base] = (textnum.powers(base, size), textnum.powers(pow(base, -1, 1 << 64), size))
        up, self.down = self.up[base]
        value = textnum.mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(base))
        self.total = np.zeros(n + 1, np.uint64)
        np.cumsum(value[raw] * up[:n], out=self.total[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.total[end] - self.total[start]) * self.down[start]

    def every(self, width: int) -> np.ndarray:
        n = len(self.total) - width
        return (self.total[width:] - self.total[:-width]) * self.down[:n]


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least of every ``width`` neighbours, from running minima forwards and backwards in blocks."""
    n = len(x)
    if n < width:
        return x[:0]
    blocks = -(-n // width)
    padded = np.full(blocks * width, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = x
    square = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(square, axis=1).ravel()
    back = np.minimum.accumulate(square[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - width + 1], ahead[width - 1 : n])


def cut_pieces(raw: np.ndarray, offsets: np.ndarray, length: int = LENGTH, anchor: int = ANCHOR):
    """(text index, start, windows, key, content hash, inner) of every piece; ``start`` counts from the text's first byte.

    ``inner`` is true at least where the key's string occurs twice in the piece, so that it may hold a window twice.
    """
    none = np.zeros(0, np.int64)
    if len(raw) < length:
        return none, none, none, none.view(np.uint64), none.view(np.uint64), none.astype(bool)
    width = length - anchor + 1
    hashes = textnum.mix(_Sums(raw, _B1).every(anchor))
    least = sliding_least(hashes, width)
    n = len(least)
    # strings that are the least of some window, and keys that are so twice within a window's reach
    padded = np.zeros(n + 2 * (width - 1), np.uint64)
    padded[width - 1 : width - 1 + n] = least
    chosen = np.flatnonzero(hashes == ~sliding_least(~padded, width))
    order = np.lexsort((chosen, hashes[chosen]))
    where, value = chosen[order], hashes[chosen[order]]
    twice = np.unique(value[1:][(value[1:] == value[:-1]) & (np.diff(where) <= width)])
    del hashes, padded
    # windows that reach over a text's end are no windows; cut there
    valid = np.zeros(n + 1, np.int8)
    sizes = np.diff(offsets)
    has = sizes >= length
    np.add.at(valid, offsets[:-1][has], 1)
    np.add.at(valid, offsets[1:][has] - length + 1, -1)
    valid = np.cumsum(valid[:n]) > 0
    change = np.empty(n, bool)
    change[0] = True
    change[1:] = (least[1:] != least[:-1]) | (valid[1:] != valid[:-1])
    begins = offsets[:-1][has]
    change[begins[begins < n]] = True
    first = np.flatnonzero(change)
    count = np.diff(np.r_[first, n])
    ok = valid[first]
    first, count = first[ok], count[ok]
    content = textnum.mix(_Sums(raw, _B2).of(first, first + count + length - 1) + count.astype(np.uint64))
    doc = np.searchsorted(offsets, first, side="right") - 1
    key = least[first]
    inner = twice[np.minimum(np.searchsorted(twice, key), len(twice) - 1)] == key if len(twice) else np.zeros(len(key), bool)
    return doc, first - offsets[doc], count, key, content, inner


def _pieces(batches):
    for batch in batches:
        raw, off = textnum.text_bytes(batch.column("text"))
        row = batch.column("row").to_numpy(zero_copy_only=False)
        for a, b in textnum.pieces(off, CHUNK):
            whole, ends = raw[off[a] : off[b]], off[a : b + 1] - off[a]
            # a longer text is cut with an overlap in which no window is lost
            spans = [(0, len(whole))] if b > a + 1 or len(whole) <= 2 * CHUNK else [(s, min(len(whole), s + CHUNK + LENGTH - 1)) for s in range(0, len(whole) - LENGTH + 1, CHUNK)]
            for s, e in spans:
                doc, start, count, key, content, inner = cut_pieces(whole[s:e], ends if len(spans) == 1 else np.array([0, e - s]))
                columns = {"row": row[a + doc], "start": (start + s).astype(np.int32), "windows": count.astype(np.int32), "key": key.view(np.int64), "content": content.view(np.int64), "inner": inner}
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns.values()], list(columns))


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """Order of all suffixes by their first ``depth`` symbols at least; sorted by doubled prefixes until all differ or ``depth`` is reached."""
    n = len(text)
    rank, known = text.astype(np.int64), 1
    bits = int(rank.max()).bit_length() + 1
    while known < 8 and bits * 2 <= 62:  # the first symbols side by side
        ahead = np.zeros(n, np.int64)
        ahead[: n - known] = rank[known:] + 1
        rank = rank << bits | ahead
        known *= 2
        bits *= 2
    order = np.argsort(rank, kind="stable")
    new = np.r_[True, rank[order][1:] != rank[order][:-1]]
    while known < depth:
        rank = np.empty(n, np.int64)
        group = np.flatnonzero(new)
        rank[order] = np.repeat(group, np.diff(np.r_[group, n]))
        alone = new & np.r_[new[1:], True]
        rest = np.flatnonzero(~alone)
        if not len(rest):
            break
        suffix = order[rest]
        ahead = np.where(suffix + known < n, rank[np.minimum(suffix + known, n - 1)] + 1, 0)
        inner = np.argsort(rank[suffix] * (n + 2) + ahead, kind="stable")
        order[rest] = suffix[inner]
        a, b = rank[suffix][inner], ahead[inner]
        new[rest] |= np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])]
        known *= 2
    return order


def repeated_starts(text: np.ndarray, separators: int, length: int) -> np.ndarray:
    """Whether the ``length`` symbols from each position also start elsewhere. Symbols under ``separators`` occur once each."""
    n = len(text)
    order = suffix_array(text, length + 1)
    before = text[order - 1]  # the transform; position 0 is preceded by the last symbol
    link = np.empty(n, np.int64)
    link[np.argsort(before, kind="stable")] = np.arange(n)
    unknown = np.ones(n + 1, bool)  # is the common prefix of rows r - 1 and r still unknown
    unknown[0] = unknown[n] = False
    # the empty string's children: one interval for each symbol
    ends = np.cumsum(np.bincount(text))
    ends = np.unique(ends[ends > 0])
    low, high = np.r_[0, ends[:-1]], ends
    unknown[high] = False
    for _ in range(1, length):
        if not len(low):
            break
        size = high - low
        row = np.repeat(low - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
        parent = np.repeat(np.arange(len(low)), size)
        at = link[row]
        order2 = np.argsort(at, kind="stable")
        at, parent, symbol = at[order2], parent[order2], before[row][order2]
        start = np.flatnonzero(np.r_[True, (parent[1:] != parent[:-1]) | (symbol[1:] != symbol[:-1])])
        low, high = at[start], at[np.r_[start[1:], len(at)] - 1] + 1
        new = unknown[high]
        low, high = low[new], high[new]
        unknown[high] = False
    out = np.zeros(n, bool)
    out[order] = unknown[:-1] | unknown[1:]
    return out


def expand(pieces: list[bytes], length: int = LENGTH) -> list[np.ndarray]:
    """For each piece, which of its windows occur in another place among all pieces."""
    sizes = np.array([len(p) for p in pieces])
    n = len(pieces)
    begin = np.cumsum(sizes + 1) - sizes - 1
    text = np.empty(int((sizes + 1).sum()), np.int64)
    ends = begin + sizes
    inside = np.ones(len(text), bool)
    inside[ends] = False
    text[inside] = np.frombuffer(b"".join(pieces), np.uint8).astype(np.int64) + n
    text[ends] = np.arange(n)
    found = repeated_starts(text, n, length)
    return [found[b : b + s - length + 1] for b, s in zip(begin, sizes, strict=True)]


def _runs(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edge = np.flatnonzero(np.diff(np.r_[0, mask.astype(np.int8), 0]))
    return edge[::2], edge[1::2]


def _expanded(batches):
    """Rows come ordered by key; whole keys are put together up to half of CHUNK bytes and one more key."""

    def worked(part):
        low, high, key, content = [], [], [], []
        for (k, c, _), mask in zip(part, expand([p for _, _, p in part]), strict=True):
            a, b = _runs(mask)
            if len(a):
                low.append(a)
                high.append(b)
                key.append(k)
                content.append(c)
        ends = pa.list_(pa.int32())
        return pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(content, pa.int64()), pa.array(low, ends), pa.array(high, ends)], ["key", "content", "low", "high"])

    held, size = [], 0
    for batch in batches:
        for k, c, p in zip(*(batch.column(x).to_pylist() for x in ("key", "content", "piece")), strict=True):
            if size >= CHUNK // 2 and held[-1][0] != k:
                yield worked(held)
                held, size = [], 0
            held.append((k, c, p))
            size += len(p)
    if held:
        yield worked(held)


def _anchors(raw: np.ndarray, key: int) -> np.ndarray:
    """Where the key's string stands in a piece."""
    return np.flatnonzero(textnum.mix(_Sums(raw, _B1).every(ANCHOR)).view(np.int64) == key)


def _contexts(batches):
    """For common keys: hashes of the bytes left and right of the key's string, at several reaches. ``tag`` is the reach, negative for the left."""
    for batch in batches:
        made = []
        for k, c, p in zip(*(batch.column(x).to_pylist() for x in ("key", "content", "piece")), strict=True):
            raw, found = np.frombuffer(p, np.uint8), []
            sums = _Sums(raw, _B2)
            for at in _anchors(raw, k).tolist():
                for reach in REACHES:
                    if at >= reach:
                        found.append((-reach, at - reach, at))
                    if at + ANCHOR + reach <= len(raw):
                        found.append((reach, at + ANCHOR, at + ANCHOR + reach))
            tag, low, high = (np.array(x, np.int64) for x in zip(*found, strict=True)) if found else [np.zeros(0, np.int64)] * 3
            made.append((k, c, [{"tag": t, "hash": h} for t, h in zip(tag.tolist(), sums.of(low, high).view(np.int64).tolist(), strict=True)]))
        if made:
            k, c, x = zip(*made, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(k, pa.int64()), pa.array(c, pa.int64()), pa.array(x, pa.list_(pa.struct([("tag", pa.int64()), ("hash", pa.int64())])))], ["key", "content", "contexts"])


def _window_hashes(batches):
    """For common keys: two hashes of every window that may occur elsewhere.

    A window with ``x`` bytes left of the key's string can do so only where another piece has the same ``x`` bytes there, and
    the same bytes on the right; ``left`` and ``right`` are the farthest reaches that another piece shares. Pieces in which the key's string
    stands twice keep all windows.
    """
    for batch in batches:
        for k, c, p, left, right in zip(*(batch.column(x).to_pylist() for x in ("key", "content", "piece", "left", "right")), strict=True):
            raw = np.frombuffer(p, np.uint8)
            one, two = _Sums(raw, _B1).every(LENGTH), _Sums(raw, _B2).every(LENGTH)
            low = np.arange(len(one))
            at = _anchors(raw, k)
            if len(at) == 1:
                beyond = {r: n for r, n in zip((0, *REACHES), (*REACHES, LENGTH), strict=True)}
                before = at[0] - low
                low = low[(before < beyond[left or 0]) & (LENGTH - ANCHOR - before < beyond[right or 0])]
            if len(low):
                struct = pa.StructArray.from_arrays([pa.array(low.astype(np.int32)), pa.array(one.view(np.int64)[low]), pa.array(two.view(np.int64)[low])], ["low", "one", "two"])
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int64()), pa.array([c], pa.int64()), pa.ListArray.from_arrays(pa.array([0, len(low)], pa.int32()), struct)], ["key", "content", "w"])


def _cut_texts(batches):
    """Bytes of the wanted pieces of each text."""
    for batch in batches:
        raw, off = textnum.text_bytes(batch.column("text"))
        for i, wanted in enumerate(batch.column("wanted").to_pylist()):
            text = raw[off[i] : off[i + 1]]
            for at in range(0, len(wanted), 2000):
                w = wanted[at : at + 2000]
                cut = [text[x["start"] : x["start"] + x["windows"] + LENGTH - 1].tobytes() for x in w]
                yield pa.RecordBatch.from_arrays([pa.array([x["key"] for x in w], pa.int64()), pa.array([x["content"] for x in w], pa.int64()), pa.array(cut, pa.binary())], ["key", "content", "piece"])


def _kept(batches):
    """The remaining bytes of each text, and what was removed."""
    for batch in batches:
        raw, off = textnum.text_bytes(batch.column("text"))
        n_bytes, removed, spans, kept = [], [], [], []
        for i, marks in enumerate(batch.column("spans").to_pylist()):
            text = raw[off[i] : off[i + 1]]
            gone = np.zeros(len(text) + 1, np.int32)
            if marks:
                np.add.at(gone, [m["start"] + x for m in marks for x in m["low"]], 1)
                np.add.at(gone, [m["start"] + x + LENGTH - 1 for m in marks for x in m["high"]], -1)
            gone = np.cumsum(gone[:-1]) > 0
            n_bytes.append(len(text))
            removed.append(int(gone.sum()))
            spans.append(len(_runs(gone)[0]))
            kept.append(text[~gone].tobytes())
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n_bytes, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(kept, pa.binary())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])


def _digested(batches):
    for batch in _kept(batches):
        sums = pa.array([hashlib.sha256(x).hexdigest() for x in batch.column("kept").to_pylist()], pa.string())
        yield pa.RecordBatch.from_arrays([*batch.columns[:4], sums], [*batch.schema.names[:4], "kept_sha256"])


def repeated_spans(texts: DataFrame) -> DataFrame:
    """(row, start, low, high): runs of repeated windows, from ``start`` + low to ``start`` + high exclusive, in ``texts`` (row, text); rows are distinct numbers, texts not null."""
    pieces = written(texts.mapInArrow(textnum.tidy(_pieces), "row bigint, start int, windows int, key bigint, content bigint, inner boolean"), "pieces")
    kinds = pieces.groupBy("key", "content").agg(F.count("*").alias("n"), F.min(F.struct("row", "start", "windows")).alias("at"), F.max("inner").alias("inner"))
    keys = kinds.groupBy("key").agg(F.sum("n").alias("total"), F.count("*").alias("kinds"), F.max("inner").alias("inner_key"), F.sum(F.col("at.windows") + LENGTH - 1).alias("bytes")).filter("total > 1 or inner_key")
    kinds = written(kinds.join(keys, "key").select("key", "content", "n", ((F.col("kinds") > 1) & (F.col("bytes") > BOUND)).alias("common"), (F.col("inner_key") | (F.col("kinds") > 1)).alias("expand"), "at"), "kinds")
    several = kinds.filter("expand").select("at.row", F.struct("key", "content", "at.start", "at.windows").alias("w")).groupBy("row").agg(F.collect_list("w").alias("wanted"))
    cut = texts.join(several, "row").mapInArrow(textnum.tidy(_cut_texts), "key bigint, content bigint, piece binary")
    cut = written(cut.join(kinds.filter("expand").groupBy("key").agg(F.max("common").alias("common")), "key"), "cut")
    # dealt out by number of bytes, not by Spark's reckoning: the work is all in Python
    tasks = max(1, int(cut.filter("not common").agg(F.sum(F.length("piece"))).first()[0] or 0) // (CHUNK // 2))
    usual = cut.filter("not common").select("key", "content", "piece").repartition(min(tasks, 1 << 20), "key").sortWithinPartitions("key")
    marks = usual.mapInArrow(textnum.tidy(_expanded), "key bigint, content bigint, low array<int>, high array<int>")
    marks = marks.unionByName(_common_marks(cut.filter("common").select("key", "content", "piece")))
    whole = kinds.filter("n > 1").select("key", "content", F.array(F.lit(0)).alias("low"), F.array("at.windows").alias("high"))
    marks = whole.unionByName(marks.join(kinds.filter("n = 1").select("key", "content"), ["key", "content"], "left_semi"))
    return pieces.join(marks, ["key", "content"]).select("row", "start", "low", "high")


def _common_marks(hot: DataFrame) -> DataFrame:
    """Repeated windows of pieces whose keys are too common to meet: by summed counts of hashes, first of contexts, then of the windows left."""
    contexts = hot.mapInArrow(textnum.tidy(_contexts), "key bigint, content bigint, contexts array<struct<tag:bigint,hash:bigint>>").select("key", "content", F.explode("contexts").alias("x")).select("key", "content", "x.tag", "x.hash")
    # counts are tables, so that the joins can split what is common
    shared = written(contexts.groupBy("key", "tag", "hash").agg(F.count("*").alias("n")).filter("n > 1").drop("n"), "shared")
    reach = contexts.join(shared, ["key", "tag", "hash"]).groupBy("key", "content").agg(F.max(F.when(F.col("tag") < 0, -F.col("tag"))).alias("left"), F.max(F.when(F.col("tag") > 0, F.col("tag"))).alias("right"))
    packed = hot.join(reach, ["key", "content"], "left").mapInArrow(textnum.tidy(_window_hashes), "key bigint, content bigint, w array<struct<low:int,one:bigint,two:bigint>>")
    windows = written(packed, "windows").select("key", "content", F.explode("w").alias("w")).select("key", "content", "w.low", "w.one", "w.two")
    twice = written(windows.groupBy("key", "one", "two").agg(F.count("*").alias("n")).filter("n > 1").drop("n"), "twice")
    found = windows.join(twice, ["key", "one", "two"]).groupBy("key", "content").agg(F.collect_list("low").alias("low"))
    return found.withColumn("high", F.transform("low", lambda x: x + 1))


def _joined_with_spans(docs: DataFrame) -> DataFrame:
    # a row's number: its id where ids are distinct and not null, else one of a table written for that
    rows = docs.select("doc_id", text_of().alias("text"))
    n, ids = docs.agg(F.count("*"), F.count_distinct("doc_id")).first()
    numbered = rows.withColumn("row", F.col("doc_id")) if n == ids else written(rows.withColumn("row", F.monotonically_increasing_id()), "numbered")
    spans = repeated_spans(numbered.select("row", "text"))
    merged = spans.groupBy("row").agg(F.collect_list(F.struct("start", "low", "high")).alias("spans"))
    return numbered.join(merged, "row", "left").select("doc_id", "text", "spans")


def remove_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and the remaining bytes (``kept``) of every row."""
    return _joined_with_spans(docs).mapInArrow(textnum.tidy(_kept), "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept binary")


def repeat_report(docs: DataFrame) -> DataFrame:
    """As ``remove_repeats``, with the remaining bytes' SHA-256 instead."""
    return _joined_with_spans(docs).mapInArrow(textnum.tidy(_digested), "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string")
