"""Factors of the transition of an undirected network of unweighted links, by products over tiles of links.

The transition is D^-1 A: only the links A and the degrees D are held. Nodes stand in chunks by their kind and a hash, in the hash's order;
a tile holds the links from one chunk to another as positions, 2 bytes a link. A block of vectors is one body of doubles for each chunk. In a
product a task takes a group of chunks and a slice of the columns, adds up its tiles while the chunks of the block pass by, and sends on what
it added: links are not joined with vectors, so that no row for a link and no sum for a part of a node's links is shuffled. Superseded blocks are dropped.
The driver holds one number for each tile.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..plans.storage import drop, written
from . import factor, kernel, network

CHUNK, TILE_LINKS, GROUP_BYTES, MOST_KINDS = 60_000, 1 << 22, 128 << 20, 16
# bodies are megabytes, so few of them make a batch
BATCH = {"spark.sql.execution.arrow.maxBytesPerBatch": "8388608"}


def _add(y: np.ndarray, counts: np.ndarray, codes: np.ndarray, x: np.ndarray) -> None:
    """Adds to each column of y the columns of x that its codes name; a row at a time, which stays in the cache."""
    to = np.flatnonzero(counts)
    if len(to):
        begin = np.r_[0, np.cumsum(counts[to], dtype=np.int64)[:-1]]
        codes, held = codes.astype(np.int64), np.empty(len(codes))
        for out, row in zip(y, x, strict=True):
            out[to] += np.add.reduceat(np.take(row, codes, out=held, mode="clip"), begin)


def _places(sources: int):
    """The type of a tile's counts and positions, by the size of the chunk of its sources."""
    return np.dtype(np.uint16 if sources < 1 << 16 else np.int32)


def _rows(batches, *names):
    for batch in batches:
        yield from zip(*(batch.column(c) for c in names), strict=True)


def _batch(**columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(list(columns.values()), list(columns))


@dataclass
class Block:
    """Vectors as rows (chunk, degrees, body), times a small matrix that is not multiplied in yet."""

    rows: DataFrame
    turn: np.ndarray

    def gram(self) -> np.ndarray:
        turn, k = self.turn, self.turn.shape[1]

        def partial(batches):
            total = np.zeros((k, k))
            for (body,) in _rows(batches, "body"):
                x = np.frombuffer(body.as_buffer()).reshape(-1, len(turn)) @ turn
                total += x.T @ x
            yield _batch(at=pa.array(np.arange(k * k)), v=pa.array(total.ravel()))

        out = np.zeros(k * k)
        for at, v in self.rows.select("body").mapInArrow(partial, "at bigint, v double").groupBy("at").agg(F.sum("v")).collect():
            out[at] = v
        return out.reshape(k, k)

    def orthonormal(self, passes: int = 2) -> Block:
        """As ``factor.orthonormal``; at least one column stays."""
        block = self
        for _ in range(passes):
            t = kernel.whitener(block.gram())
            if not t.shape[1]:
                return Block(self.rows, np.zeros((len(self.turn), 1)))
            block = Block(self.rows, block.turn @ t)
        return block


@dataclass
class Tiles:
    names: DataFrame  # (chunk, names, hashes): the nodes of each chunk by hash
    members: DataFrame  # (node, h, chunk)
    rows: DataFrame  # (dst, src, links, body): for each node of a chunk how many links of it the tile has, then the sources' positions
    own: DataFrame  # (chunk, degrees)
    sizes: dict[int, int]
    links: dict[tuple[int, int], int]

    @classmethod
    def undirected(cls, edges: DataFrame) -> Tiles:
        """From edges whose direction, weights, repeats and loops do not count."""
        kind = edges.schema["src"].dataType.simpleString()
        ends, seen = edges.filter("src <> dst").select("src", "dst"), Observation()
        every = ends.observe(seen, F.count(F.lit(1)).alias("n")).select(F.explode(F.array("src", "dst")).alias("node")).distinct()
        every = written(every, "nodes")
        of = network.kind_of if kind == "string" else lambda node: F.lit("")
        sizes = {k: n for k, n in every.groupBy(of("node").alias("kind")).agg(F.count("*")).limit(MOST_KINDS + 1).collect()}
        if len(sizes) > MOST_KINDS:
            of, sizes = lambda node: F.lit(""), {"": every.count()}
        least = int(np.ceil(np.sqrt(2 * seen.get["n"] / TILE_LINKS) / max(1, len(sizes))))
        many = {k: max(1, -(-n // CHUNK), min(least, n)) for k, n in sorted(sizes.items())}
        count, salt = max(1, sum(many.values())), 0
        while every.groupBy(F.xxhash64(F.lit(salt), "node").alias("h")).count().filter("count > 1").count():
            salt += 1

        def chunk(node, h):
            out, before = F.lit(0), 0
            for k, n in many.items():
                out, before = F.when(of(node) == F.lit(k), F.pmod(h, F.lit(n)).cast("int") + before).otherwise(out), before + n
            return out

        h = lambda node: F.xxhash64(F.lit(salt), node)
        members = every.select("node", h("node").alias("h"), chunk("node", h("node")).alias("chunk"))
        names = written(members.groupBy("chunk").agg(F.sort_array(F.collect_list(F.struct("h", "node"))).alias("x")).select("chunk", F.col("x.node").alias("names"), F.col("x.h").alias("hashes")), "names")
        pairs = ends.select(h("src").alias("a"), h("dst").alias("b"), "src", "dst").select("a", "b", chunk("src", F.col("a")).alias("ca"), chunk("dst", F.col("b")).alias("cb"))
        rows = written(_tiled(pairs, names, count), "tiles", BATCH)
        each = dict(names.select("chunk", F.size("names")).collect())
        own = written(_degrees(rows, each), "degrees", BATCH)
        links = {(d, s): n for d, s, n in rows.select("dst", "src", "links").collect()}
        return cls(names, members, rows, own, each, links)

    def random(self, r: int, seed: int) -> Block:
        """The numbers of ``factor.random_block``."""
        names, count = factor.columns("x", r), max(self.sizes) + 1
        at = self.members.repartitionById(count, "chunk").sortWithinPartitions("chunk", "h")

        def packed(batches):
            now, held = None, []

            def made():
                return _batch(chunk=pa.array([now], pa.int32()), degrees=pa.array([None], pa.binary()), body=pa.array([np.concatenate(held).tobytes()], pa.binary()))

            for batch in batches:
                x, chunk = factor._values(batch, names), batch.column("chunk").to_numpy()
                cuts = [0, *(np.flatnonzero(chunk[1:] != chunk[:-1]) + 1), len(chunk)]
                for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                    if b > a and held and chunk[a] != now:
                        yield made()
                        held = []
                    if b > a:
                        now = int(chunk[a])
                        held.append(x[a:b])
            if held:
                yield made()

        rows = factor.random_block(at, r, seed, ("chunk",)).mapInArrow(packed, "chunk int, degrees binary, body binary")
        return Block(rows, np.eye(r))

    def _plan(self, k: int, tasks: int) -> tuple[dict, dict, int]:
        """(the group of each chunk, the groups that take each chunk's vectors, the number of slices) of least traffic, of those that fit a task and use all."""
        chunks, into = sorted(self.sizes), dict.fromkeys(self.sizes, 0)
        for (d, _), n in self.links.items():
            into[d] += n
        body = sum((n + self.sizes[d]) * _places(self.sizes[s]).itemsize for (d, s), n in self.links.items())
        total, best = max(1, sum(into.values())), None
        for r in sorted({*range(1, min(len(chunks), 4 * tasks) + 1), len(chunks)}):
            group, before = {}, 0
            for d in chunks:
                group[d] = min(r - 1, (before + into[d] // 2) * r // total)
                before += into[d]
            nodes, takes = [0] * r, {}
            for d in chunks:
                nodes[group[d]] += self.sizes[d]
            for d, s in self.links:
                takes.setdefault(s, set()).add(group[d])
            slices = min(k, max(-(-tasks // r), -(-max(nodes) * 8 * k // GROUP_BYTES)))
            fits = max(nodes) * 8 * -(-k // slices) <= GROUP_BYTES
            cost = sum(self.sizes[s] * 8 * k * len(g) for s, g in takes.items()) + slices * body
            if best is None or (not fits, cost) < best[0]:
                best = ((not fits, cost), group, {s: sorted(g) for s, g in takes.items()}, slices)
        return best[1:]

    def times(self, block: Block, transposed: bool = False) -> Block:
        """P times the block, or P^T times it, as a written block."""
        spark, turn, sizes, k = self.rows.sparkSession, block.turn, self.sizes, block.turn.shape[1]
        group, takes, slices = self._plan(k, spark.sparkContext.defaultParallelism)
        cuts = [k * i // slices for i in range(slices + 1)]
        shape = "task int, kind int, dst int, src int, body binary"

        def vectors(batches):
            for chunk, degrees, body in _rows(batches, "chunk", "degrees", "body"):
                chunk = chunk.as_py()
                x = np.frombuffer(body.as_buffer()).reshape(-1, len(turn)) @ turn
                if transposed:
                    x /= np.frombuffer(degrees.as_buffer())[:, None]
                for i in range(slices):
                    part = np.ascontiguousarray(x[:, cuts[i] : cuts[i + 1]].T).tobytes()
                    for g in takes.get(chunk, ()):
                        yield _batch(task=pa.array([g * slices + i], pa.int32()), kind=pa.array([0], pa.int32()), dst=pa.array([-1], pa.int32()), src=pa.array([chunk], pa.int32()), body=pa.array([part], pa.binary()))

        def links(batches):
            for batch in batches:
                first = np.array([group[d] * slices for d in batch.column("dst").to_pylist()], np.int32)
                for i in range(slices):
                    yield _batch(task=pa.array(first + i), kind=pa.array(np.ones(len(first), np.int32)), dst=batch.column("dst"), src=batch.column("src"), body=batch.column("body"))

        def added(batches):
            now, sums, x = None, {}, None

            def made():
                for chunk, y in sums.items():
                    yield _batch(chunk=pa.array([chunk], pa.int32()), slice=pa.array([now % slices], pa.int32()), body=pa.array([y.tobytes()], pa.binary()))

            for task, kind, dst, src, body in _rows(batches, "task", "kind", "dst", "src", "body"):
                task, dst, src = task.as_py(), dst.as_py(), src.as_py()
                if task != now:
                    yield from made()
                    now, sums = task, {}
                wide = cuts[now % slices + 1] - cuts[now % slices]
                if not kind.as_py():
                    x = np.array(np.frombuffer(body.as_buffer())).reshape(wide, sizes[src])
                    continue
                told, n = np.frombuffer(body.as_buffer(), _places(sizes[src])), sizes[dst]
                if dst not in sums:
                    sums[dst] = np.zeros((wide, n))
                _add(sums[dst], told[:n], told[n:], x)
            yield from made()

        def whole(batches):
            now, degrees, parts = None, None, []

            def made():
                y = np.concatenate(parts).T if parts else np.zeros((sizes[now], k))
                if not transposed:
                    y = y / np.frombuffer(degrees)[:, None]
                return _batch(chunk=pa.array([now], pa.int32()), degrees=pa.array([degrees], pa.binary()), body=pa.array([y.tobytes()], pa.binary()))

            for chunk, part, body in _rows(batches, "chunk", "slice", "body"):
                chunk, part = chunk.as_py(), part.as_py()
                if chunk != now:
                    if now is not None:
                        yield made()
                    now, parts = chunk, []
                if part < 0:
                    degrees = body.as_py()
                else:
                    parts.append(np.frombuffer(body.as_buffer()).reshape(-1, sizes[chunk]))
            if now is not None:
                yield made()

        dealt = block.rows.mapInArrow(vectors, shape).unionByName(self.rows.select("dst", "src", "body").mapInArrow(links, shape))
        summed = dealt.repartitionById((max(group.values()) + 1) * slices, "task").sortWithinPartitions("task", "src", "kind", "dst").mapInArrow(added, "chunk int, slice int, body binary")
        every = summed.unionByName(self.own.select("chunk", F.lit(-1).alias("slice"), F.col("degrees").alias("body")))
        out = every.repartitionById(max(sizes) + 1, "chunk").sortWithinPartitions("chunk", "slice").mapInArrow(whole, "chunk int, degrees binary, body binary")
        return Block(written(out, "block", BATCH), np.eye(k))

    def degrees(self) -> DataFrame:
        """(node, degree) by the collapsed links."""
        kind = self.members.schema["node"].dataType.simpleString()

        def listed(batches):
            for names, degrees in _rows(batches, "names", "degrees"):
                yield _batch(node=names.values, degree=pa.array(np.frombuffer(degrees.as_buffer()).astype(np.int64)))

        return self.names.select("chunk", "names").join(self.own, "chunk").select("names", "degrees").mapInArrow(listed, f"node {kind}, degree bigint")

    def energy(self) -> float:
        """The sum of the transition's squares."""

        def partial(batches):
            yield _batch(v=pa.array([sum(float((1 / np.frombuffer(d.as_buffer())).sum()) for (d,) in _rows(batches, "degrees"))]))

        return self.own.select("degrees").mapInArrow(partial, "v double").agg(F.sum("v")).first()[0] or 0.0

    def factorize(self, rank: int, oversample: int = 8, power_rounds: int = 3, seed: int = 42, rank_tol: float = 1e-9) -> tuple[Block, Block, np.ndarray]:
        """The left and right factors as blocks, and the values: what ``factor.factorize`` gives by its randomised method."""

        basis = self.times(self.random(rank + oversample, seed)).orthonormal()
        for _ in range(power_rounds):
            back = self.times(basis, True).orthonormal()
            drop(basis.rows)
            basis = self.times(back).orthonormal()
            drop(back.rows)
        image = self.times(basis, True)
        value, vector = np.linalg.eigh(image.gram())
        order = np.argsort(-value, kind="stable")[:rank]
        s = np.sqrt(np.maximum(value[order], 0.0))
        keep = s > rank_tol * max(s.max(initial=0.0), 1e-300)
        vector, s = vector[:, order[keep]], s[keep]
        return Block(basis.rows, basis.turn @ vector), Block(image.rows, image.turn @ (vector / s)), s

    def table(self, left: Block, right: Block) -> DataFrame:
        """(node, l_*, r_*) of two blocks."""
        kind, k = self.members.schema["node"].dataType.simpleString(), left.turn.shape[1]
        columns = [*factor.columns("l", k), *factor.columns("r", k)]

        def turned(turn):
            def work(batches):
                for chunk, body in _rows(batches, "chunk", "body"):
                    x = np.frombuffer(body.as_buffer()).reshape(-1, len(turn)) @ turn
                    yield _batch(chunk=pa.array([chunk.as_py()], pa.int32()), body=pa.array([x.tobytes()], pa.binary()))

            return work

        def listed(batches):
            names, parts = None, []
            for side, told, body in _rows(batches, "side", "names", "body"):
                if side.as_py() == 0:
                    names, parts = told.values, []
                    continue
                parts.append(np.frombuffer(body.as_buffer()).reshape(len(names), -1))
                if len(parts) == 2:
                    for a in range(0, len(names), 8192):
                        x = np.concatenate([p[a : a + 8192] for p in parts], axis=1)
                        yield pa.RecordBatch.from_arrays([names[a : a + 8192], *[pa.array(np.ascontiguousarray(x[:, i])) for i in range(2 * k)]], ["node", *columns])

        rows = self.names.select("chunk", F.lit(0).alias("side"), "names", F.lit(None).cast("binary").alias("body"))
        for side, block in ((1, left), (2, right)):
            made = block.rows.select("chunk", "body").mapInArrow(turned(block.turn), "chunk int, body binary")
            rows = rows.unionByName(made.select("chunk", F.lit(side).alias("side"), F.lit(None).cast(f"array<{kind}>").alias("names"), "body"))
        out = rows.repartitionById(max(self.sizes, default=0) + 1, "chunk").sortWithinPartitions("chunk", "side").select("side", "names", "body")
        return written(out.mapInArrow(listed, ", ".join([f"node {kind}", *[f"{c} double" for c in columns]])), "factors", BATCH)


def _tiled(pairs: DataFrame, names: DataFrame, count: int) -> DataFrame:
    """(dst, src, links, body) of (a, b, ca, cb): hashes of a link's ends and their chunks."""
    shape = "tile int, side int, body binary"

    def packed(batches):
        held, size = [], 0

        def made():
            a, b, ca, cb = (np.concatenate([h[i] for h in held]) for i in range(4))
            back = ca > cb
            a, b, ca, cb = np.where(back, b, a), np.where(back, a, b), np.where(back, cb, ca), np.where(back, ca, cb)
            tile = ca.astype(np.int64) * count + cb
            order = np.argsort(tile, kind="stable")
            a, b, tile = a[order], b[order], tile[order]
            cuts = [0, *(np.flatnonzero(tile[1:] != tile[:-1]) + 1), len(tile)]
            bodies = [a[x:y].tobytes() + b[x:y].tobytes() for x, y in zip(cuts[:-1], cuts[1:], strict=True)]
            return _batch(tile=pa.array(tile[cuts[:-1]].astype(np.int32)), side=pa.array(np.full(len(bodies), 2, np.int32)), body=pa.array(bodies, pa.binary()))

        for batch in batches:
            if batch.num_rows:
                held.append([batch.column(c).to_numpy() for c in ("a", "b", "ca", "cb")])
                size += batch.num_rows
                if size >= 1 << 20:
                    yield made()
                    held, size = [], 0
        if held:
            yield made()

    def hashes(batches):
        for chunk, told in _rows(batches, "chunk", "hashes"):
            chunk, body = chunk.as_py(), told.values.to_numpy().tobytes()
            for other in range(count):
                yield _batch(tile=pa.array([min(chunk, other) * count + max(chunk, other)], pa.int32()), side=pa.array([int(other < chunk)], pa.int32()), body=pa.array([body], pa.binary()))

    def built(batches):
        now, sides, a, b = None, {}, [], []

        def one(dst, src, row, col, n, m):
            counts = np.bincount(row, minlength=n).astype(_places(m))
            return _batch(dst=pa.array([dst], pa.int32()), src=pa.array([src], pa.int32()), links=pa.array([len(col)], pa.int64()), body=pa.array([counts.tobytes() + col.astype(_places(m)).tobytes()], pa.binary()))

        def made():
            if not a:
                return
            u, v = divmod(now, count)
            x, y = sides[0], sides[0] if u == v else sides[1]
            i, j = np.searchsorted(x, np.concatenate(a)), np.searchsorted(y, np.concatenate(b))
            if u == v:
                i, j = np.concatenate([i, j]), np.concatenate([j, i])
            i, j = np.divmod(np.unique(i * len(y) + j), len(y))
            yield one(u, v, i, j, len(x), len(y))
            if u != v:
                order = np.argsort(j, kind="stable")
                yield one(v, u, j[order], i[order], len(y), len(x))

        for tile, side, body in _rows(batches, "tile", "side", "body"):
            tile, side = tile.as_py(), side.as_py()
            if tile != now:
                yield from made()
                now, sides, a, b = tile, {}, [], []
            told = np.frombuffer(body.as_buffer(), np.int64)
            if side < 2:
                sides[side] = told
            else:
                a.append(told[: len(told) // 2])
                b.append(told[len(told) // 2 :])
        yield from made()

    every = pairs.mapInArrow(packed, shape).unionByName(names.select("chunk", "hashes").mapInArrow(hashes, shape))
    dealt = every.repartition(min(128, count * (count + 1) // 2), "tile").sortWithinPartitions("tile", "side")
    return dealt.mapInArrow(built, "dst int, src int, links bigint, body binary")


def _degrees(rows: DataFrame, sizes: dict[int, int]) -> DataFrame:
    def told(batches):
        for dst, src, body in _rows(batches, "dst", "src", "body"):
            a = np.frombuffer(body.as_buffer(), _places(sizes[src.as_py()]))
            yield _batch(chunk=pa.array([dst.as_py()], pa.int32()), degrees=pa.array([a[: sizes[dst.as_py()]].astype(np.int32).tobytes()], pa.binary()))

    def added(batches):
        now, total = None, None
        for chunk, body in _rows(batches, "chunk", "degrees"):
            chunk, a = chunk.as_py(), np.frombuffer(body.as_buffer(), np.int32).astype(float)
            if chunk != now:
                if now is not None:
                    yield _batch(chunk=pa.array([now], pa.int32()), degrees=pa.array([total.tobytes()], pa.binary()))
                now, total = chunk, a
            else:
                total = total + a
        if now is not None:
            yield _batch(chunk=pa.array([now], pa.int32()), degrees=pa.array([total.tobytes()], pa.binary()))

    return rows.select("dst", "src", "body").mapInArrow(told, "chunk int, degrees binary").repartition("chunk").sortWithinPartitions("chunk").mapInArrow(added, "chunk int, degrees binary")
