"""Nearest neighbours by additive quantisation: full-dimensional residual codebooks, beam-search codes, tables of products, exact checks by bounds.

A vector's code names one word of every codebook; their sum stands for the vector. Codebooks
start as k-means of residuals on a bounded sample (``sample`` rows) and are fitted again by
least squares to the sample's codes. Codes come from a beam search over codebooks. Every valid
row is indexed by its code, the norm of what the code stands for, and the gap between that and the vector. For a query, a table of its products
with all words scores codes by lookups. In every block the ``shortlist`` vectors that score best are measured exactly first; a vector is
at least as far as what its code stands for less the gap, so those whose bound exceeds the nearest found cannot be among these, and all others are measured too.
So the result is the exact one on any rows; what codes cannot tell apart costs time only.

Codes are fitted to vectors from which the sample's mean is taken and which are divided by its median norm; distances are measured on the vectors as given.

Equal vectors are one entry with the ``top`` + 1 smallest ids: copies beyond these cannot be among the nearest.
Entries are packed into blocks of up to ``ROW_BLOCK`` entries and ``BLOCK_BYTES`` bytes of vectors, queries into blocks of ``QUERY_BLOCK``. A task takes one block of queries
through a stripe of up to ``STRIPE`` blocks of entries and keeps its best ones, so vectors are dealt out once for each block of queries.

Rows with a null id, and vectors that are null, zero, or hold null or non-finite components take no part.
Distances hold between vectors of one length; each length that occurs is searched for itself. Rows that repeat an id are
candidates and queries of their own; a query leaves out its own row alone. Ties go to the
smaller id. Fewer candidates than ``top`` give fewer rows.
"""

from __future__ import annotations

import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import shipped, written

shipped(sys.modules[__name__])

BOOKS, WORDS, BEAM, SAMPLE = 24, 256, 4, 8192
SHORTLIST, TOP = 256, 10
ROW_BLOCK, QUERY_BLOCK, STRIPE = 8192, 8192, 16
BLOCK_BYTES = 4 << 20


def _nearest(x, words):
    return ((words**2).sum(1)[None, :] - 2 * x @ words.T).argmin(1)


def _means(x, k, rng, rounds=8):
    words = x[rng.choice(len(x), k, replace=len(x) < k)].copy()
    for _ in range(rounds):
        at = _nearest(x, words)
        count = np.bincount(at, minlength=k)
        total = np.zeros_like(words)
        np.add.at(total, at, x)
        words = np.where(count[:, None] > 0, total / np.maximum(count, 1)[:, None], x[rng.integers(0, len(x), k)])
    return words


def encode(x: np.ndarray, books: np.ndarray, beam: int = BEAM, step: int = 2048) -> np.ndarray:
    """Codes (rows, books) by beam search: after each codebook the ``beam`` sums nearest the vector stay."""
    out = np.zeros((len(x), len(books)), np.uint8)
    norms = (books**2).sum(2)
    for at in range(0, len(x), step):
        rest = x[at : at + step][:, None, :].astype(np.float32)
        codes = np.zeros((len(rest), 1, 0), np.uint8)
        for m, words in enumerate(books):
            gap = (rest**2).sum(2)[:, :, None] - 2 * rest @ words.T + norms[m]
            n, held, k = gap.shape
            flat = gap.reshape(n, held * k)
            keep = min(beam, held * k) if m < len(books) - 1 else 1
            best = np.argpartition(flat, keep - 1, axis=1)[:, :keep]
            parent, word = best // k, best % k
            rest = np.take_along_axis(rest, parent[:, :, None], 1) - words[word]
            codes = np.concatenate([np.take_along_axis(codes, parent[:, :, None], 1), word[:, :, None].astype(np.uint8)], 2)
        out[at : at + step] = codes[:, 0]
    return out


def decode(codes: np.ndarray, books: np.ndarray) -> np.ndarray:
    return sum(words[codes[:, m]] for m, words in enumerate(books))


def train(x: np.ndarray, books: int = BOOKS, words: int = WORDS, refits: int = 2, sweeps: int = 4, seed: int = 8) -> np.ndarray:
    """Codebooks (books, words, dimensions) from sample vectors."""
    rng, x = np.random.default_rng(seed), x.astype(np.float32)
    words = min(words, len(x))
    out, rest = [], x
    for _ in range(books):
        out.append(_means(rest, words, rng))
        rest = rest - out[-1][_nearest(rest, out[-1])]
    out = np.stack(out)
    for _ in range(refits):
        codes = encode(x, out)
        rest = x - decode(codes, out)
        for m in [*range(books)] * sweeps:  # one codebook after another, the others held: no matrix of all words by all words
            rest += out[m][codes[:, m]]
            count, total = np.bincount(codes[:, m], minlength=words), np.zeros_like(out[m])
            np.add.at(total, codes[:, m], rest)
            out[m] = np.where(count[:, None] > 0, total / (count[:, None] + 0.05), out[m])
            rest -= out[m][codes[:, m]]
    return out


def scored(tables: np.ndarray, codes: np.ndarray, norms: np.ndarray) -> np.ndarray:
    """(queries, entries): norm + table entries, the squared distance to what a code stands for less the query's squared norm."""
    score = np.broadcast_to(norms, (len(tables), len(norms))).copy()
    for m in range(codes.shape[1]):
        score += tables[:, m][:, codes[:, m]]
    return score


def distances(v: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Euclidean distances of rows from one vector; differences whose squares leave the range of doubles are scaled first."""
    gap = v - q
    out = np.sqrt((gap**2).sum(1))
    odd = ~((out > 1e-140) & (out < 1e150))
    if odd.any():
        most = np.abs(gap[odd]).max(1)
        unit = np.where((most > 0) & (most < np.inf), most, 1.0)
        scaled = unit * np.sqrt(((gap[odd] / unit[:, None]) ** 2).sum(1))
        out[odd] = np.where((out[odd] > 1e-140) & (out[odd] < np.inf), out[odd], scaled)
    return out


def valid_vectors(vectors: DataFrame, id_column: str = "vec_id", column: str = "embedding") -> DataFrame:
    """(vec_id, v) of the rows that take part."""
    v = F.col(column).cast("array<double>")
    rows = vectors.select(F.col(id_column).cast("long").alias("vec_id"), v.alias("v")).filter(F.col("vec_id").isNotNull())
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return rows.filter(F.coalesce(fine, F.lit(False)))


def _wide(batch, column):
    return batch.column(column).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)


def _eased(v, mean, unit):
    with np.errstate(all="ignore"):
        return (v - mean) / unit


def _coded(books, mean, unit):
    """(entry, block, least, v) to (entry, block, least, v, code, norm, gap)."""

    def work(batches):
        for batch in batches:
            if batch.num_rows:
                x = _eased(_wide(batch, "v"), mean, unit)
                with np.errstate(all="ignore"):
                    codes = encode(x, books)
                    stands = decode(codes, books.astype(np.float64))
                    norms, gap = (stands**2).sum(1), np.sqrt(((x - stands) ** 2).sum(1))
                yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in ("entry", "block", "least", "v")], pa.array([c.tobytes() for c in codes], pa.binary()), pa.array(norms), pa.array(gap)], ["entry", "block", "least", "v", "code", "norm", "gap"])

    return work


def _packed(columns: dict):
    """Rows that come ordered by block to one row for each block; ``columns`` names each column's numpy type, or None for bytes as they are."""

    def pack(block, parts):
        made = [b"".join(x for p in parts for x in p[c]) if kind is None else np.concatenate([p[c] for p in parts]).astype(kind).tobytes() for c, kind in columns.items()]
        return pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), *[pa.array([m], pa.binary()) for m in made]], ["block", *columns])

    def work(batches):
        now, parts = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            block = batch.column("block").to_numpy()
            cut = np.flatnonzero(np.r_[True, block[1:] != block[:-1], True])
            whole = {c: batch.column(c).to_pylist() if kind is None else _wide(batch, c) if pa.types.is_list(batch.column(c).type) else batch.column(c).to_numpy() for c, kind in columns.items()}
            for a, b in zip(cut[:-1], cut[1:], strict=True):
                if block[a] != now and parts:
                    yield pack(now, parts)
                    parts = []
                now = int(block[a])
                parts.append({c: x[a:b] for c, x in whole.items()})
        if parts:
            yield pack(now, parts)

    return work


def _dealt(rows: DataFrame, key: str, n: int) -> DataFrame:
    return rows.withColumn("block", F.pmod(F.xxhash64(key), F.lit(n)).cast("int"))


def nearest_in(best, q, x, table, block, unit: float, rough: float, keep: int, shortlist: int):
    """The ``keep`` nearest entries (score, least, entry) of ``best`` and a block's, ordered by score, least id and entry, for one query.

    ``table`` is the query's row of code scores, ``x`` the query as the codes see it, ``unit`` their measure, ``rough`` what rounding may move a sum of words.
    """
    entry, least, v, norms, gap = block
    own = float(x @ x)
    slack = 1e-9 * (own + norms) + rough * (np.sqrt(own) + np.sqrt(norms))
    low = (np.sqrt(np.maximum(table + own - slack, 0.0)) - gap * (1 + 1e-9) - rough) * unit * (1 - 1e-9)
    done = np.zeros(len(entry), bool)

    def measured(best, at):
        for a in range(0, len(at), max(1, BLOCK_BYTES // (8 * v.shape[1]))):
            part = at[a : a + max(1, BLOCK_BYTES // (8 * v.shape[1]))]
            far = distances(v[part], q)
            if len(best[0]) == keep:
                near = far <= best[0][-1]
                part, far = part[near], far[near]
            joined = [np.concatenate(c) for c in zip(best, (far, least[part], entry[part]), strict=True)]
            order = np.lexsort(joined[::-1])[:keep]
            best = tuple(c[order] for c in joined)
        return best

    if shortlist < len(entry):
        first = np.argpartition(table, shortlist - 1)[:shortlist]
        done[first] = True
        best = measured(best, first)
    limit = best[0][-1] if len(best[0]) == keep else np.inf
    rest = np.flatnonzero(~(low > limit) & ~done)  # a bound that is no number leaves nothing out
    return measured(best, rest) if len(rest) else best


def _searched(books, mean, unit, shortlist: int, keep: int, width: int):
    """From rows (kind, ids, least, x, code, norms, gaps) ordered by (q_block, stripe, kind), a block of queries before blocks of entries: each query's nearest entries in the stripe."""

    def done(ids, best):
        rows = [np.concatenate(c) for c in zip(*best, strict=True)] if best else []
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, [len(b[0]) for b in best])), pa.array(rows[2]), pa.array(rows[1]), pa.array(rows[0])], ["q_row", "entry", "least", "score"])

    rough = 1e-12 * float(np.sqrt((books.astype(np.float64) ** 2).sum(2)).max())

    def work(batches):
        queries, q, x, best = np.zeros(0, np.int64), None, None, []
        for batch in batches:
            for row in range(batch.num_rows):
                kind, ids, least, body, codes, norms, gaps = (batch.column(c)[row].as_py() for c in ("kind", "ids", "least", "x", "code", "norm", "gap"))
                ids, v = np.frombuffer(ids, np.int64), np.frombuffer(body).reshape(-1, width)
                if kind == 0:
                    yield from done(queries, best)
                    queries, q, x = ids, v, _eased(v, mean, unit)
                    best = [(np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(ids)
                    continue
                codes, norms = np.frombuffer(codes, np.uint8).reshape(len(ids), -1), np.frombuffer(norms)
                block = ids, np.frombuffer(least, np.int64), v, norms, np.frombuffer(gaps)
                for at in range(0, len(queries), 128):
                    with np.errstate(all="ignore"):
                        score = scored(-2 * np.einsum("qd,mkd->qmk", x[at : at + 128], books, optimize=True), codes, norms)
                        for i, table in enumerate(score, at):
                            best[i] = nearest_in(best[i], q[i], x[i], table, block, unit, rough, keep, shortlist)
        yield from done(queries, best)

    return work


def _nearest_of(rows: DataFrame, width: int, every: int, top: int, shortlist: int, sample: int) -> DataFrame:
    """The search among vectors of one length: rows (row, vec_id, v)."""
    place = F.row_number().over(Window.partitionBy("v").orderBy("vec_id", "row"))
    few = rows.withColumn("place", place).filter(F.col("place") <= top + 1)
    entries = few.groupBy("v").agg(F.sort_array(F.collect_list(F.struct("vec_id", "row"))).alias("members"))
    entries = written(entries.withColumn("entry", F.monotonically_increasing_id()), "entries")
    drawn = np.array([r[0] for r in entries.select("v").orderBy(F.xxhash64("v"), "v").limit(sample).collect()], np.float64)
    with np.errstate(all="ignore"):
        mean = drawn.mean(0) if np.isfinite(drawn.mean(0)).all() else np.zeros(width)
        unit = float(np.median(distances(drawn, mean))) if len(drawn) else 1.0
        unit = unit if 1e-300 < unit < 1e300 else 1.0
        books = np.nan_to_num(train(np.clip((drawn - mean) / unit, -1e6, 1e6)))
    queries = written(rows.filter(F.col("vec_id") % every == 0), "queries")
    block_rows = max(1, min(ROW_BLOCK, BLOCK_BYTES // (8 * width)))
    n_blocks, n_queries = -(-entries.count() // block_rows), max(1, -(-queries.count() // QUERY_BLOCK))
    stripe = min(STRIPE, -(-n_blocks // 64))
    n_stripes = -(-n_blocks // stripe)
    least = F.col("members")[0]["vec_id"].alias("least")
    codes = _dealt(entries.select("entry", least, "v"), "entry", n_blocks).mapInArrow(_coded(books, mean, unit), "entry bigint, block int, least bigint, v array<double>, code binary, norm double, gap double")
    kinds = {"entry": np.int64, "least": np.int64, "v": np.float64, "code": None, "norm": np.float64, "gap": np.float64}
    index = codes.repartition("block").sortWithinPartitions("block").mapInArrow(_packed(kinds), "block int, " + ", ".join(f"{c} binary" for c in kinds))
    index = written(index, "index")
    asked = _dealt(queries.select("row", "v"), "row", n_queries).repartition("block").sortWithinPartitions("block").mapInArrow(_packed({"row": np.int64, "v": np.float64}), "block int, row binary, v binary")
    none = [F.lit(None).cast("binary").alias(c) for c in ("code", "norm", "gap")]
    one = asked.select(F.col("block").alias("q_block"), F.explode(F.sequence(F.lit(0), F.lit(n_stripes - 1))).alias("stripe"), F.lit(0).alias("kind"), F.col("row").alias("ids"), F.lit(None).cast("binary").alias("least"), F.col("v").alias("x"), *none)
    two = index.select(F.explode(F.sequence(F.lit(0), F.lit(n_queries - 1))).alias("q_block"), F.expr(f"block div {stripe}").cast("int").alias("stripe"), F.lit(1).alias("kind"), F.col("entry").alias("ids"), "least", F.col("v").alias("x"), "code", "norm", "gap")
    met = one.unionByName(two).repartition(n_queries * n_stripes, "q_block", "stripe").sortWithinPartitions("q_block", "stripe", "kind")
    found = met.select("kind", "ids", "least", "x", "code", "norm", "gap").mapInArrow(_searched(books, mean, unit, shortlist, top + 1, width), "q_row bigint, entry bigint, least bigint, score double")
    # one entry more than ``top``: the query's own may be among them
    place = F.row_number().over(Window.partitionBy("q_row").orderBy("score", "least", "entry"))
    near = written(found.withColumn("place", place).filter(F.col("place") <= top + 1).select("q_row", "entry", "score"), "nearest")
    exact = near.join(entries.select("entry", "members"), "entry").join(queries.select(F.col("row").alias("q_row"), F.col("vec_id").alias("query_id")), "q_row")
    each = exact.select("q_row", "query_id", "score", F.explode("members").alias("m")).filter(F.col("m.row") != F.col("q_row"))
    ranked = each.withColumn("rank", F.row_number().over(Window.partitionBy("q_row").orderBy("score", "m.vec_id", "m.row")))
    return ranked.filter(F.col("rank") <= top).select("query_id", "rank", F.col("m.vec_id").alias("vec_id"), "score")


def nearest(vectors: DataFrame, every: int = 100, top: int = TOP, shortlist: int = SHORTLIST, sample: int = SAMPLE) -> DataFrame:
    """query_id, rank, vec_id and score for each query (ids divisible by ``every``), over all other rows."""
    rows = valid_vectors(vectors).withColumn("row", F.monotonically_increasing_id()).withColumn("width", F.size("v"))
    rows = written(rows, "vectors")
    out = None
    for width in sorted(r[0] for r in rows.select("width").distinct().collect()):
        found = _nearest_of(rows.filter(F.col("width") == width).drop("width"), width, every, top, shortlist, sample)
        out = found if out is None else out.unionByName(found)
    return out if out is not None else vectors.sparkSession.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
