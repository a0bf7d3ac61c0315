"""Near-duplicates by weighted MinHash of shingle multisets (BagMinHash), bands and exact overlap.

A text's multiset holds its runs of five words with their counts. Each shingle has one
Poisson process over time for every block of weights [0, 1), [1, 2), [2, 4), [4, 8) ...,
whose points carry a register and a place in the block, by which the block is halved
down to single weights; points above the shingle's count do not belong to it. The
earliest point of each register is the signature, so that two texts agree in a register
with the probability of their weighted Jaccard similarity. Points are made in arrays for
all shingles of many texts up to a time by which all registers are likely full; texts with
empty registers go again with twice the time.

Signatures are cut into bands. In each bucket of equal bands all texts are compared
with its leader, the text whose buckets are largest together: of copies made from one text
that is the text itself. The links found are joined into components; in the next rounds
further leaders are compared with the members of other components, and in buckets of at
most ``SMALL`` texts all pairs between components are. What larger buckets still hold in
different components is compared too, all pairs of it, block by block: first an exact filter leaves out texts that cannot
have a link. Shingles are ordered by the number of these texts that hold them, rarest first, and two
texts over the threshold share one among each one's first total - ceil(threshold * total) + 1; a text with
none of these in another component's text has no link there. The others stand in blocks of ``BLOCK_NODES`` texts and ``BLOCK_BYTES``
bytes, those of a bucket's largest component apart, as they need not meet each other, and pairs of blocks of one bucket are dealt out; overlaps come from products of their shingle counts. So no
pair that shares a band is left out unless its texts are joined already. Every link is verified by the exact
overlap of the two multisets: sum of minima / sum of maxima >= threshold.

Rows with equal texts (by 128-bit digest) are one node throughout. Null texts are empty; empty
texts, and texts without words, are duplicates of equal texts alone; texts of one to four
words have one shingle. Rows with a null doc_id take part, and a class of only such
rows has a null id. Repeated rows are in one class. Empty tables give empty results.
"""

from __future__ import annotations

import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import textnum
from .common import shipped, text_of, written

shipped(textnum)
shipped(sys.modules[__name__])

WIDTH, THRESHOLD = 5, 0.8
BANDS, ROWS = 32, 4
SMALL = 24  # nodes of a bucket up to which pairs between components are compared one by one, not in blocks
BLOCK_NODES, BLOCK_BYTES = 256, 4 << 20
FEW_LINKS = 1 << 17  # links whose components one task finds; more are joined by rounds of stars
_STEP = 0x9E3779B97F4A7C15


def multisets(raw: np.ndarray, offsets: np.ndarray, width: int = WIDTH):
    """(text index, shingle hash, count), ordered by text and hash."""
    docs, hashes = textnum.shingles(*textnum.words(raw, offsets)[:2], width)
    if not len(docs):
        return docs, hashes, docs
    order = np.lexsort((hashes, docs))
    docs, hashes = docs[order], hashes[order]
    first = np.flatnonzero(np.r_[True, (docs[1:] != docs[:-1]) | (hashes[1:] != hashes[:-1])])
    return docs[first], hashes[first], np.diff(np.r_[first, len(docs)])


def _points(doc, shingle, count, until, registers):
    """(slot, time, name) of the points up to each text's time, one array triple at a time."""
    block, low = 0, 0
    while True:
        size = 1 if not block else 1 << (block - 1)
        live = np.flatnonzero(count > low)
        if not len(live):
            return
        d, c, stop = doc[live], count[live], until[doc[live]]
        state, time, k = textnum.mix(shingle[live] ^ textnum.mix(np.array([block + 1], np.uint64))), np.zeros(len(live)), 0
        while len(d):
            k += 1
            drawn = textnum.mix(state + np.uint64(k * _STEP & (1 << 64) - 1))
            time = time - np.log(textnum.unit(drawn)) / size
            on = time <= stop
            d, c, stop, state, time, drawn = d[on], c[on], stop[on], state[on], time[on], drawn[on]
            if not len(d):
                break
            name = textnum.mix(drawn ^ np.uint64(0xA5A5A5A55A5A5A5A))
            slot = d * registers + ((name >> np.uint64(40)) % np.uint64(registers)).astype(np.int64)
            place = low + (((name & np.uint64(0xFFFFFFFF)) * np.uint64(size)) >> np.uint64(32)).astype(np.int64)
            held = place < c
            yield slot[held], time[held], name[held]
        low, block = low + size, block + 1


def signatures(doc, shingle, count, n: int, registers: int = BANDS * ROWS) -> np.ndarray:
    """(n, registers) names of the earliest points; rows of texts without shingles are 0."""
    total = np.bincount(doc, count, n)
    best, name = np.full(n * registers, np.inf), np.zeros(n * registers, np.uint64)
    until = registers * (np.log(registers) + 4.0) / np.maximum(total, 1)
    todo = total > 0
    while todo.any():
        use = todo[doc]
        made = list(_points(doc[use], shingle[use], count[use], until, registers))
        for slot, time, _ in made:
            np.minimum.at(best, slot, time)
        for slot, time, x in made:
            won = best[slot] == time
            name[slot[won]] = x[won]
        todo &= np.isinf(best.reshape(n, registers)).any(axis=1)
        until = until * 2
    return name.reshape(n, registers)


def band_keys(names: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """(texts, bands) keys, each over the band's number and registers."""
    n, registers = names.shape
    odd = textnum.powers(0xD1342543DE82EF95, registers // bands + 1)[1:]
    total = (names.reshape(n, bands, -1) * odd).sum(axis=2, dtype=np.uint64)
    return textnum.mix(total + textnum.mix(np.arange(1, bands + 1, dtype=np.uint64)))


def _bands(batches):
    for batch in batches:
        raw, off = textnum.text_bytes(batch.column("text"))
        for a, b in textnum.pieces(off, 2 * textnum.BLOCK):
            doc, shingle, count = multisets(raw[off[a] : off[b]], off[a : b + 1] - off[a])
            keys = band_keys(signatures(doc, shingle, count, b - a))
            has = np.zeros(b - a, bool)
            has[doc] = True
            flat = pa.array(keys[has].view(np.int64).ravel())
            ends = np.r_[0, np.cumsum(has * BANDS)].astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(a, b - a), batch.column("digest").slice(a, b - a), pa.ListArray.from_arrays(pa.array(ends), flat)], ["doc_id", "digest", "bands"])


def _shingled(batches):
    for batch in batches:
        raw, off = textnum.text_bytes(batch.column("text"))
        node = batch.column("node").to_numpy()
        for a, b in textnum.pieces(off, 2 * textnum.BLOCK):
            doc, shingle, count = multisets(raw[off[a] : off[b]], off[a : b + 1] - off[a])
            total = np.bincount(doc, count, b - a).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (node[a:b][doc], shingle.view(np.int64), count.astype(np.int64), total[doc])], ["node", "shingle", "count", "total"])


def overlap(left: list[bytes], right: list[bytes], threshold: float = THRESHOLD) -> np.ndarray:
    """Whether each pair of texts reaches the threshold, by exact multiset overlap."""
    n = len(left)
    side = []
    for texts in (left, right):
        off = np.r_[0, np.cumsum([len(t) for t in texts])].astype(np.int64)
        side.append(multisets(np.frombuffer(b"".join(texts), np.uint8), off))
    (d1, s1, c1), (d2, s2, c2) = side
    doc, shingle, count = np.r_[d1, d2], np.r_[s1, s2], np.r_[c1, c2]
    order = np.lexsort((shingle, doc))
    doc, shingle, count = doc[order], shingle[order], count[order]
    same = np.flatnonzero((doc[1:] == doc[:-1]) & (shingle[1:] == shingle[:-1]))
    least = np.bincount(doc[same], np.minimum(count[same], count[same + 1]), n)
    most = np.bincount(doc, count, n) - least
    return (most > 0) & (least >= threshold * most - 1e-9)


def block_links(texts: list[bytes], left: np.ndarray, right: np.ndarray, threshold: float = THRESHOLD) -> np.ndarray:
    """(len(left), len(right)): whether each pair of texts reaches the threshold, by exact multiset overlap."""
    doc, shingle, count = multisets(np.frombuffer(b"".join(texts), np.uint8), np.r_[0, np.cumsum([len(t) for t in texts])].astype(np.int64))
    total = np.bincount(doc, count, len(texts))
    # a shingle that is there c times stands as c different ones
    at = np.repeat(np.arange(len(doc)), count)
    turn = np.arange(len(at)) - np.repeat(np.cumsum(count) - count, count)
    _, column = np.unique(textnum.mix(shingle[at] + textnum.mix(turn.astype(np.uint64))), return_inverse=True)
    doc, n = doc[at], int(column.max(initial=-1)) + 1
    sides = []
    for rows in (left, right):
        place = np.full(len(texts), -1)
        place[rows] = np.arange(len(rows))
        own = place[doc] >= 0
        sides.append((place[doc[own]], column[own]))
    both_hold = (np.bincount(sides[0][1], minlength=n) > 0) & (np.bincount(sides[1][1], minlength=n) > 0)
    number = np.cumsum(both_hold) - 1
    sides = [(r[both_hold[c]], number[c[both_hold[c]]]) for r, c in sides]
    sides = [(r[o], c[o]) for r, c in sides for o in [np.argsort(c, kind="stable")]]
    least = np.zeros((len(left), len(right)))
    for first in range(0, int(both_hold.sum()), 2048):
        wide = []
        for (r, c), rows in zip(sides, (left, right), strict=True):
            a, b = np.searchsorted(c, [first, first + 2048])
            x = np.zeros((len(rows), 2048), np.float32)
            x[r[a:b], c[a:b] - first] = 1
            wide.append(x)
        least += wide[0] @ wide[1].T
    most = total[left][:, None] + total[right][None, :] - least
    return (most > 0) & (least >= threshold * most - 1e-9)


def _block_pairs(batches):
    """Links between components, from rows ordered by (band, x, y): the texts of blocks x and y of a bucket."""

    def worked(rows):
        own, component, node = (np.array([r[i] for r in rows]) for i in (0, 1, 2))
        x, y = rows[0][4], rows[0][5]
        left, right = np.flatnonzero(own == x), np.flatnonzero(own == y)
        ok = block_links([r[3] for r in rows], left, right) & (component[left][:, None] != component[right][None, :])
        i, j = np.nonzero(ok)
        u, v = node[left[i]], node[right[j]]
        keep = u < v if x == y else u != v
        a, b = np.minimum(u, v)[keep], np.maximum(u, v)[keep]
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    held, now = [], None
    for batch in batches:
        for at in range(0, batch.num_rows, 128):  # few texts at once as Python objects
            part = batch.slice(at, 128)
            for band, x, y, own, component, node, text in zip(*(part.column(c).to_pylist() for c in ("band", "x", "y", "own", "component", "node", "text")), strict=True):
                if (band, x, y) != now and held:
                    yield worked(held)
                    held = []
                now = (band, x, y)
                held.append((own, component, node, text.encode(), x, y))
    if held:
        yield worked(held)


def _verified(batches):
    for batch in batches:
        keep = []
        for at in range(0, batch.num_rows, 128):  # few texts at once as Python objects
            part = batch.slice(at, 128)
            keep.append(overlap(*[[t.encode() for t in part.column(c).to_pylist()] for c in ("left_text", "right_text")]))
        ok = pa.array(np.concatenate(keep) if keep else np.zeros(0, bool))
        yield pa.RecordBatch.from_arrays([batch.column("a").filter(ok), batch.column("b").filter(ok)], ["a", "b"])


def least_nodes(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, the least node of each one's component)."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    u, v, least = at[: len(u)], at[len(u) :], np.arange(len(nodes))
    while True:
        low = np.minimum(least[u], least[v])
        now = least.copy()
        for side in (u, v):
            np.minimum.at(now, least[side], low)
        while (now[now] != now).any():
            now = now[now]
        if (now == least).all():
            return nodes, nodes[least]
        least = now


def _joined_here(batches):
    held = [[batch.column(c).to_numpy() for c in ("u", "v")] for batch in batches]
    if held:
        nodes, least = least_nodes(*(np.concatenate(x) for x in zip(*held, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(least, pa.int64())], ["node", "component"])


def components(edges: DataFrame, a: str = "a", b: str = "b", few: int = FEW_LINKS) -> DataFrame:
    """(node, component) for every node of ``edges``; the component is its least node.

    Up to ``few`` links are a matter of one task; more are joined by moving stars to smaller centres until nothing changes.
    """
    pairs = written(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).filter("u <> v").distinct(), "links")
    if pairs.count() <= few:
        return pairs.coalesce(1).mapInArrow(textnum.tidy(_joined_here), "node bigint, component bigint")
    before = None
    while True:
        # every node's larger neighbours go to its least neighbour
        both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        # then its smaller neighbours, and itself
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.col("u"), F.col("v"))).alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        pairs = written(small, "stars")
        now = pairs.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    return pairs.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(pairs.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


def _buckets(nodes: DataFrame) -> DataFrame:
    """(band, node, n, weight) of buckets with two nodes or more: ``n`` is the bucket's nodes, ``weight`` the sum of n over the node's buckets."""
    rows = nodes.select("node", F.explode("bands").alias("band"))
    sizes = written(rows.groupBy("band").agg(F.count("*").alias("n")).filter("n > 1"), "bucket-sizes")  # a table, so that the join can split large buckets
    sized = written(rows.join(sizes, "band"), "members")
    return written(sized.join(sized.groupBy("node").agg(F.sum("n").alias("weight")), "node"), "buckets")


def _mixed_bands(named: DataFrame) -> DataFrame:
    """Bands whose nodes are of several components."""
    return written(named.groupBy("band").agg(F.min("component").alias("low"), F.max("component").alias("high")).filter("low < high").select("band"), "mixed-bands")


def _asked(buckets: DataFrame, groups: DataFrame | None, led: DataFrame | None):
    """(pairs, leaders): each bucket's leader with the members of other components, and in small buckets all pairs between components."""
    if groups is None:
        named = buckets.withColumn("component", F.col("node"))
    else:
        named = buckets.join(groups, "node", "left").withColumn("component", F.coalesce("component", "node"))
    free = named if led is None else named.join(led, "node", "left_anti")
    leader = written(free.groupBy("band").agg(F.max(F.struct("weight", "node", "component")).alias("leader")), "leaders")
    pairs = named.join(leader, "band").filter("component <> leader.component").select("node", F.col("leader.node").alias("other"))
    if groups is not None:
        small = named.filter(F.col("n") <= SMALL)
        small = small.join(_mixed_bands(small), "band").select("band", "node", "component")
        other = small.select("band", F.col("node").alias("other"), F.col("component").alias("apart"))
        pairs = pairs.unionByName(small.join(other, "band").filter("node < other and component <> apart").select("node", "other"))
    return pairs.select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b")).distinct(), leader.select("leader.node").distinct()


def _dealt(live: DataFrame, texts: DataFrame) -> DataFrame:
    """(band, x, y, own, component, node): every node in block ``own`` for each pair of blocks (x, y) of its bucket that it takes part in. ``live`` has (band, node, component), buckets of one component left out."""
    # buckets of the same texts are one
    sized = written(live.join(texts.select("node", F.octet_length("text").alias("bytes")), "node"), "sized")
    marks = [F.bit_xor(F.xxhash64(F.lit(k), "node")).alias(f"mark_{k}") for k in (0, 1)]
    once = sized.groupBy("band").agg(F.count("*").alias("n"), F.sum("bytes").alias("bytes"), *marks).groupBy("n", "bytes", "mark_0", "mark_1").agg(F.min("band").alias("band"))
    # the bucket's largest component stands in blocks of its own, which only meet the blocks of the rest; the texts' bytes and number decide how many there are
    shares = sized.join(once.select("band"), "band").groupBy("band", "component").agg(F.count("*").alias("n"), F.sum("bytes").alias("bytes"))
    sides = shares.groupBy("band").agg(F.max(F.struct("n", "bytes", "component")).alias("main"), F.sum("n").alias("n"), F.sum("bytes").alias("bytes"))
    parts = lambda n, size: F.greatest(F.ceil(n / BLOCK_NODES), F.ceil(size / BLOCK_BYTES)).cast("int")
    sides = written(sides.select("band", F.col("main.component").alias("main"), parts(F.col("main.n"), F.col("main.bytes")).alias("mains"), parts(F.col("n") - F.col("main.n"), F.col("bytes") - F.col("main.bytes")).alias("rests")), "sides")
    inside, drawn = F.col("component") == F.col("main"), F.xxhash64(F.lit(2), "node")
    own = F.when(inside, F.col("rests") + F.pmod(drawn, "mains")).otherwise(F.pmod(drawn, "rests")).cast("int")
    meets = F.sequence(F.lit(0), F.col("rests") + F.when(inside, 0).otherwise(F.col("mains")) - 1)
    dealt = live.join(sides, "band").withColumn("own", own).withColumn("other", F.explode(meets))
    return dealt.select("band", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own", "component", "node")


def _crowded_links(buckets: DataFrame, groups: DataFrame, texts: DataFrame) -> DataFrame | None:
    """All links (a, b) between different components that share a bucket over ``SMALL``; None where there is no such bucket."""
    named = buckets.filter(F.col("n") > SMALL).join(groups, "node", "left").select("band", "node", F.coalesce("component", "node").alias("component"))
    members = written(named.join(_mixed_bands(named), "band"), "crowded")
    if members.isEmpty():
        return None
    crowd = written(members.select("node", "component").distinct(), "crowd")
    held = written(texts.hint("merge").join(crowd, "node").select("node", "text").mapInArrow(textnum.tidy(_shingled), "node bigint, shingle bigint, count bigint, total bigint"), "shingles")
    # a shingle of one text alone links nothing; such shingles come first in their text's order and only take up its room
    spread = held.groupBy("shingle").agg(F.count("*").alias("df")).filter("df > 1")
    own = Window.partitionBy("node")
    place = F.sum("count").over(own.orderBy("df", "shingle").rowsBetween(Window.unboundedPreceding, -1))
    shared = held.join(spread, "shingle").withColumn("before", F.col("total") - F.sum("count").over(own) + F.coalesce(place, F.lit(0)))
    first = shared.filter(F.col("before") <= F.col("total") - F.ceil(THRESHOLD * F.col("total") - 1e-9)).select("node", "shingle")
    keys = written(first.join(crowd, "node"), "keys")
    across = written(keys.groupBy("shingle").agg(F.min("component").alias("low"), F.max("component").alias("high")).filter("low < high").select("shingle"), "across")
    live = members.join(keys.join(across, "shingle").select("node").distinct(), "node").select("band", "node", "component")
    live = written(live.join(_mixed_bands(live), "band"), "live")
    dealt = _dealt(live, texts)
    with_text = dealt.join(texts.hint("merge"), "node").repartition("band", "x", "y").sortWithinPartitions("band", "x", "y")
    found = with_text.select("band", "x", "y", "own", "component", "node", "text").mapInArrow(textnum.tidy(_block_pairs), "a bigint, b bigint")
    return written(found.distinct(), "block-links")


def _linked(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Those pairs that reach the threshold."""
    linked = (
        pairs.join(texts.select(F.col("node").alias("a"), F.col("text").alias("left_text")).hint("merge"), "a")
        .join(texts.select(F.col("node").alias("b"), F.col("text").alias("right_text")).hint("merge"), "b")
        .mapInArrow(textnum.tidy(_verified), "a bigint, b bigint")
    )
    return written(linked, "verified")


def _digest() -> Column:
    return F.unhex(F.md5(text_of()))


def similar_groups(docs: DataFrame, rounds: int = 3):
    """(rows, groups): (doc_id, digest, node) of every row, node being one number for each text, and (node, component) of nodes with links."""
    base = docs.select("doc_id", text_of().alias("text"), _digest().alias("digest"))
    signed = written(base.mapInArrow(textnum.tidy(_bands), "doc_id bigint, digest binary, bands array<bigint>"), "bands")
    nodes = signed.groupBy("digest").agg(F.min("doc_id").alias("least"), F.first("bands").alias("bands"))
    nodes = written(nodes.withColumn("node", F.monotonically_increasing_id()), "nodes")
    rows = written(signed.select("doc_id", "digest").join(nodes.select("digest", "node"), "digest"), "numbered")
    buckets = _buckets(nodes)
    # one text of every node that shares a bucket, fetched in one shuffle for all rounds; the joins are merges at every size
    wanted = buckets.select("node").distinct().join(nodes.select("node", "least", F.col("digest").alias("own")), "node")
    texts = base.join(wanted.hint("merge"), (F.col("digest") == F.col("own")) & F.col("doc_id").eqNullSafe(F.col("least")))
    texts = written(texts.groupBy("node").agg(F.first("text").alias("text")), "texts")
    found = tried = groups = led = None
    for _ in range(rounds):
        pairs, leaders = _asked(buckets, groups, led)
        if tried is not None:
            pairs = pairs.join(tried, ["a", "b"], "left_anti")
        pairs = written(pairs, "pairs")
        if pairs.isEmpty():
            break
        linked = _linked(pairs, texts)
        leaders = written(leaders, "led")
        led = leaders if led is None else led.unionByName(leaders)
        tried = pairs if tried is None else tried.unionByName(pairs)
        found = linked if found is None else found.unionByName(linked)
        groups = written(components(found), "groups")
    if groups is not None:
        more = _crowded_links(buckets, groups, texts)
        if more is not None and not more.isEmpty():
            groups = written(components(found.unionByName(more)), "groups")
    if groups is None:
        groups = docs.sparkSession.createDataFrame([], "node bigint, component bigint")
    return rows, groups


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, class_id (the class's least doc_id) and class_size for every row."""
    rows, groups = similar_groups(docs)
    named = written(rows.join(groups, "node", "left").select("doc_id", F.coalesce("component", "node").alias("component")), "named")
    classes = written(named.groupBy("component").agg(F.min("doc_id").alias("class_id"), F.count("*").alias("class_size")), "classes")
    return named.join(classes, "component").select("doc_id", "class_id", "class_size")


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """The row of least doc_id of each class, with all its columns; of repeated rows one."""
    rows, groups = similar_groups(docs)
    named = rows.join(groups, "node", "left").select("doc_id", "digest", F.coalesce("component", "node").alias("component"))
    kept = named.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "digest")).alias("k")).select(F.col("k.doc_id").alias("kept_id"), F.col("k.digest").alias("kept_digest"))
    base = docs.select(F.struct("*").alias("whole"), F.col("doc_id").alias("own_id"), _digest().alias("own_digest"))
    out = base.join(kept, base["own_id"].eqNullSafe(kept["kept_id"]) & (base["own_digest"] == kept["kept_digest"]), "left_semi")
    if not rows.groupBy("doc_id", "digest").count().filter("count > 1").isEmpty():
        out = out.dropDuplicates(["own_id", "own_digest"])
    return out.select("whole.*")
