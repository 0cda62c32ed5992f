"""Nearest neighbours by cosine: score-aware anisotropic product quantisation, four-bit scans, exact reranking.

Vectors are normalised; the inner product with a query is then the cosine. A bounded sample (``sample`` rows in hash order)
fits coarse centres (``cells_for``: the root of the number of rows, within bounds) and, on the residuals, ``PAIRS`` codebooks of 16 codewords
for two dimensions each. The loss weighs the error along the vector ``eta`` times as much as the error across it, because only
errors along it move large inner products; codes are chosen by coordinate descent on that loss and codebooks by its least squares.

How many cells a query probes is measured by brute force: ``asked_exactly`` of the queries, first in hash order, are compared with every row, and
the fewest cells that hold ``recall`` of their true neighbours are probed. Clustered vectors need few; vectors without any structure need most,
at any number of cells.

All rows are encoded. Rows of one coarse cell are dealt over blocks by a hash of their id, so a common vector or a hot cell
never meets in one task; so are the queries of a cell, and every block of rows meets every block of queries. A block is scanned through tables
of two codes per byte, and its best ``rerank`` rows per query are scored exactly. Every row keeps the parts of its quantisation error along and
across itself, which bound its true inner product by the scanned one; each row that the bound lets reach the ``k``-th best is scored exactly too.
So a block loses no neighbour, however coarse its codes are: tight groups cost exact scores instead. The
``k`` best (in double precision, ties to smaller ids) leave the block; a window with a limit per query merges the blocks.

Defined cases: vectors that are null, empty, zero, or hold null or non-finite values take no part; nor do vectors whose
length differs from the most common one of the sample; vectors are scaled by a power of two before they are squared, so that any
finite one takes part; ties go to the smaller id; rows with equal ids are candidates each; fewer candidates than ``k`` are all
returned; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

LEVELS = 16
#: Scans add single-precision tables; no sum of theirs is further off.
ROUNDING = 1e-4


@dataclass
class Quantiser:
    centres: np.ndarray  # (cells, dim)
    books: np.ndarray  # (pairs, LEVELS, 2)
    eta: float
    dim: int

    def cells(self, x: np.ndarray) -> np.ndarray:
        """Nearest centre (of unit vectors: by distance)."""
        return (x @ self.centres.T - 0.5 * (self.centres**2).sum(axis=1)).argmax(axis=1)

    def padded(self, x: np.ndarray) -> np.ndarray:
        return np.pad(x, ((0, 0), (0, 2 * len(self.books) - x.shape[1]))).reshape(len(x), -1, 2)

    def encode(self, x: np.ndarray, cell: np.ndarray, sweeps: int = 2) -> np.ndarray:
        """Codes (n, pairs): first the nearest codewords, then sweeps that weigh the error along x."""
        residual, along = self.padded(x - self.centres[cell]), self.padded(x)
        gap = residual[:, :, None, :] - self.books[None]  # (n, pairs, LEVELS, 2)
        across = (gap**2).sum(axis=3)
        parallel = np.einsum("npld,npd->npl", gap, along)
        codes = across.argmin(axis=2)
        rows = np.arange(len(x))
        total = np.take_along_axis(parallel, codes[:, :, None], 2)[:, :, 0].sum(axis=1)
        for _ in range(sweeps):
            for p in range(len(self.books)):
                rest = total - parallel[rows, p, codes[:, p]]
                loss = across[:, p] + (self.eta - 1) * (rest[:, None] + parallel[:, p]) ** 2
                codes[:, p] = loss.argmin(axis=1)
                total = rest + parallel[rows, p, codes[:, p]]
        return codes.astype(np.uint8)

    def errors(self, x: np.ndarray, cell: np.ndarray, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of unit vectors, their errors' parts along themselves, and the lengths of the rest."""
        error = (self.padded(x - self.centres[cell]) - self.books[np.arange(len(self.books)), codes]).reshape(len(x), -1)
        along = (error[:, : x.shape[1]] * x).sum(axis=1)
        return along, np.sqrt(np.maximum((error**2).sum(axis=1) - along**2, 0))

    def packed(self, codes: np.ndarray) -> np.ndarray:
        return (codes[:, ::2] | (codes[:, 1::2] << 4)).astype(np.uint8)

    def scan(self, queries: np.ndarray, cell: int, packed: np.ndarray) -> np.ndarray:
        """Approximate inner products (queries x rows of a cell) from tables of two codes per byte."""
        tables = np.einsum("pld,qpd->qpl", self.books, self.padded(queries)).astype(np.float32)
        out = np.repeat((queries @ self.centres[cell]).astype(np.float32)[:, None], len(packed), axis=1)
        for p in range(packed.shape[1]):
            both = (tables[:, 2 * p + 1, :, None] + tables[:, 2 * p, None, :]).reshape(len(queries), 256)
            out += both[:, packed[:, p]]
        return out


def fit(x: np.ndarray, cells: int, eta: float = 4.0, rounds: int = 4, seed: int = 3) -> Quantiser:
    """Coarse centres by k-means, then alternating codes and least squares of the anisotropic loss."""
    rng, (n, dim) = np.random.default_rng(seed), x.shape
    cells = max(1, min(cells, n))
    centres = x[rng.choice(n, cells, replace=False)].copy()
    for _ in range(8):
        near = (x @ centres.T - 0.5 * (centres**2).sum(axis=1)).argmax(axis=1)
        for c in range(cells):
            if (near == c).any():
                centres[c] = x[near == c].mean(axis=0)
    pairs = -(-dim // 4) * 2  # an even number of two-dimensional pairs
    q = Quantiser(centres, np.zeros((pairs, LEVELS, 2)), eta, dim)
    cell = q.cells(x)
    residual, along = q.padded(x - centres[cell]), q.padded(x)
    q.books = residual[rng.choice(n, LEVELS, replace=n < LEVELS)].transpose(1, 0, 2).copy()
    some = np.arange(n)[:4000]
    for _ in range(rounds):
        codes = q.encode(x[some], cell[some])
        # unknowns: codewords, flattened; one row per vector for the error along it, counts for the rest
        design = np.zeros((len(some), pairs, LEVELS, 2))
        np.put_along_axis(design, codes[:, :, None, None].astype(np.int64), along[some][:, :, None, :], axis=2)
        design = design.reshape(len(some), -1)
        target = (residual[some] * along[some]).sum(axis=(1, 2))
        normal = (eta - 1) * design.T @ design
        right = (eta - 1) * design.T @ target
        counts, sums = np.zeros((pairs, LEVELS)), np.zeros((pairs, LEVELS, 2))
        for p in range(pairs):
            counts[p] = np.bincount(codes[:, p], minlength=LEVELS)
            np.add.at(sums[p], codes[:, p], residual[some][:, p])
        normal[np.diag_indices_from(normal)] += np.repeat(counts.ravel(), 2) + 1e-3
        right += sums.ravel() + 1e-3 * q.books.ravel()
        q.books = np.linalg.solve(normal, right).reshape(pairs, LEVELS, 2)
    return q


def _scaled(rows: list) -> np.ndarray:
    """The vectors, each by the power of two that brings its largest component to between a half and one."""
    x = np.array(rows, np.float64)
    return np.ldexp(x, -np.frexp(np.abs(x).max(axis=1, keepdims=True))[1])


def _unit(rows: list) -> np.ndarray:
    x = _scaled(rows)
    return x / np.sqrt((x**2).sum(axis=1, keepdims=True))


def cells_for(rows: int, sample: int) -> int:
    """Coarse cells: the root of the number of rows, but no more than leave forty sampled rows to a cell."""
    return max(1, min(int(np.sqrt(rows)), sample // 40))


def probes_for(x: np.ndarray, q: Quantiser, k: int, recall: float, asked: int = 400) -> int:
    """The fewest cells, in the order in which a query probes them, that hold ``recall`` of its ``k`` nearest within the sample."""
    some = np.arange(0, len(x), max(1, len(x) // asked))
    close = x[some] @ x.T
    close[np.arange(len(some)), some] = -np.inf
    near = np.argsort(-close, axis=1, kind="stable")[:, : min(k, len(x) - 1)]
    place = np.argsort(np.argsort(-(x[some] @ q.centres.T), axis=1, kind="stable"), axis=1)  # of every cell
    needed = np.sort(np.take_along_axis(place, q.cells(x)[near], 1).ravel()) + 1
    return int(needed[min(len(needed) - 1, int(np.ceil(recall * len(needed))) - 1)]) if len(needed) else 1


def probes_measured(rows: DataFrame, queries: DataFrame, shared, k: int, recall: float, asked: int) -> int:
    """The fewest cells that hold ``recall`` of the true ``k`` nearest rows, by brute force, of ``asked`` of the queries."""
    drawn = queries.orderBy(F.xxhash64("_id"), "_id").limit(asked).collect()  # bounded by ``asked``
    if not drawn:
        return 1
    own, of = np.array([r["_id"] for r in drawn]), rows.sparkSession.sparkContext.broadcast(_unit([r["_v"] for r in drawn]))

    def compare(batches):
        at = np.arange(len(own))[:, None]
        score, ids, cell = np.full((len(own), k), -np.inf), np.zeros((len(own), k), np.int64), np.zeros((len(own), k), np.int32)
        for b in batches:
            for lo in range(0, b.num_rows, 2048):
                part = b.slice(lo, 2048)
                x, i = _unit(part.column(1).to_pylist()), part.column(0).to_numpy()
                near = of.value @ x.T
                near[own[:, None] == i[None, :]] = -np.inf
                score = np.hstack([score, near])
                ids, cell = np.hstack([ids, np.tile(i, (len(own), 1))]), np.hstack([cell, np.tile(shared.value.cells(x).astype(np.int32), (len(own), 1))])
                best = np.argpartition(-score, k - 1, axis=1)[:, :k]
                score, ids, cell = score[at, best], ids[at, best], cell[at, best]
        found = np.isfinite(score)
        query = np.broadcast_to(at.astype(np.int32), found.shape)
        yield pa.RecordBatch.from_arrays([pa.array(c[found]) for c in (query, ids, cell, score)], names=["_t", "_id", "_cell", "_s"])

    place = F.row_number().over(Window.partitionBy("_t").orderBy(F.desc("_s"), "_id"))
    true = rows.mapInArrow(compare, "_t int, _id bigint, _cell int, _s double").withColumn("_n", place).where(F.col("_n") <= k)
    near = true.select("_t", "_cell").collect()  # ``k`` rows of each
    order = np.argsort(np.argsort(-(of.value @ shared.value.centres.T), axis=1, kind="stable"), axis=1)
    needed = np.sort([order[r["_t"], r["_cell"]] for r in near]) + 1
    return int(needed[min(len(needed) - 1, int(np.ceil(recall * len(needed))) - 1)]) if len(needed) else 1


def usable(df: DataFrame, vector_col: str, id_col: str) -> DataFrame:
    """Rows (_id, _v array<double>) of the vectors that take part."""
    v = F.col("_v")
    rows = df.select(df[id_col].cast("long").alias("_id"), df[vector_col].cast("array<double>").alias("_v"))
    sound = F.forall(v, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf")))
    return rows.where(F.col("_id").isNotNull() & v.isNotNull() & sound & F.exists(v, lambda e: e != 0))


def nearest(
    df: DataFrame,
    queries: DataFrame,
    vector_col: str = "embedding",
    id_col: str = "vec_id",
    k: int = 5,
    cells: int | None = None,
    probes: int | None = None,
    recall: float = 0.98,
    rerank: int = 32,
    sample: int = 10_000,
    block_rows: int = 4096,
    block_queries: int = 2048,
    eta: float = 4.0,
    asked_exactly: int = 256,
) -> DataFrame:
    """Rows (query_id, rank, id, score): per query its ``k`` nearest other rows, found through the index."""
    spark = df.sparkSession
    rows, asked = usable(df, vector_col, id_col), usable(queries, vector_col, id_col)
    schema = f"query_id bigint, rank int, {id_col} bigint, score double"
    # bounded by ``sample`` rows
    drawn = [r[0] for r in rows.orderBy(F.xxhash64("_id"), "_id").select("_v").limit(sample).collect()]
    if not drawn:
        return spark.createDataFrame([], schema)
    lengths = np.bincount([len(v) for v in drawn])
    dim = int(lengths.argmax())
    rows, asked = rows.where(F.size("_v") == dim), asked.where(F.size("_v") == dim)
    seen = _unit([v for v in drawn if len(v) == dim])
    quantiser = fit(seen, cells or cells_for(rows.count(), len(seen)), eta)
    shared = spark.sparkContext.broadcast(quantiser)  # centres and codebooks: bounded by the sample
    probes = min(probes or probes_measured(rows, asked, shared, k, recall, asked_exactly), len(quantiser.centres))

    def cell_of(batches):
        q = shared.value
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                yield pa.RecordBatch.from_arrays([pa.array(q.cells(_unit(b.column(0).slice(at, 2048).to_pylist())).astype(np.int32))], names=["_cell"])

    def encode(batches):
        q = shared.value
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                part = b.slice(at, 2048)
                x = _unit(part.column(1).to_pylist())
                cell = q.cells(x)
                codes = q.encode(x, cell)
                along, across = q.errors(x, cell, codes)
                packed = pa.array([c.tobytes() for c in q.packed(codes)], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(cell.astype(np.int32)), packed, pa.array(along), pa.array(across)], names=["_id", "_v", "_cell", "_codes", "_along", "_across"])

    coded = rows.mapInArrow(encode, "_id bigint, _v array<double>, _cell int, _codes binary, _along double, _across double")
    # one count per cell, which the sample bounds
    sizes = {r[0]: r[1] for r in rows.select("_v").mapInArrow(cell_of, "_cell int").groupBy("_cell").count().collect()}

    def blocks(per_cell: dict[int, int], size: int):
        return F.element_at(F.create_map(*[F.lit(v) for c in range(len(quantiser.centres)) for v in (c, max(1, -(-per_cell.get(c, 0) // size)))]), F.col("_cell"))

    def every(n):
        return F.explode(F.sequence(F.lit(0), (n - 1).cast("int")))

    def probe(batches):
        q = shared.value
        for b in batches:
            if b.num_rows:
                x = _unit(b.column(1).to_pylist())
                score = x @ q.centres.T
                best = np.argsort(-score, axis=1, kind="stable")[:, :probes]
                take = pa.array(np.repeat(np.arange(b.num_rows), best.shape[1]))
                yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), pa.array(best.ravel().astype(np.int32))], names=["_q", "_qv", "_cell"])

    sent = asked.mapInArrow(probe, "_q bigint, _qv array<double>, _cell int")
    wanted = {r[0]: r[1] for r in sent.groupBy("_cell").count().collect()}
    rows_in, asked_in = blocks(sizes, block_rows), blocks(wanted, block_queries)
    coded = coded.withColumn("_block", F.pmod(F.xxhash64("_id"), rows_in).cast("int")).withColumn("_part", every(asked_in))
    sent = sent.withColumn("_part", F.pmod(F.xxhash64("_q"), asked_in).cast("int")).withColumn("_block", every(rows_in))

    def search(key, left, right):
        if not left.num_rows or not right.num_rows:
            return pa.table({"query_id": pa.array([], pa.int64()), "_id": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})
        left = left.take(pa.array(np.argsort(left.column("_id").to_numpy(), kind="stable")))
        ids, raw = left.column("_id").to_numpy(), _scaled(left.column("_v").to_pylist())
        unit = raw / np.sqrt((raw**2).sum(axis=1, keepdims=True))
        packed = np.stack([np.frombuffer(c, np.uint8) for c in left.column("_codes").to_pylist()])
        along, across = left.column("_along").to_numpy(), left.column("_across").to_numpy()
        qs, ps, ss = [], [], []
        for at in range(0, right.num_rows, 256):
            part = right.slice(at, 256)
            asked_ids, exact = part.column("_q").to_numpy(), _scaled(part.column("_qv").to_pylist())
            asked_unit = exact / np.sqrt((exact**2).sum(axis=1, keepdims=True))
            rough = shared.value.scan(asked_unit, key[0].as_py(), packed)
            rough[asked_ids[:, None] == ids[None, :]] = -np.inf
            true = None
            for r, (qid, y) in enumerate(zip(asked_ids.tolist(), exact)):
                others = np.isfinite(rough[r])
                some = np.argpartition(-rough[r], rerank)[:rerank] if rerank < len(ids) else np.arange(len(ids))
                some = some[others[some]]
                least = np.sort(unit[some] @ asked_unit[r])[-k] if len(some) >= k else -1.0
                # s (1 - along) <= rough + sqrt(1 - s^2) across, whose two sides cross once from 0 up
                able = others & ((rough[r] >= least * (1 - along) - np.sqrt(max(0.0, 1 - least * least)) * across - ROUNDING) | (along > 1)) if least >= 0 else others
                some = np.flatnonzero(able)
                if len(some) * 16 > len(ids):  # most rows: all queries of the slice at once
                    true = asked_unit @ unit.T if true is None else true
                    close = true[r][some]
                else:
                    close = unit[some] @ asked_unit[r]
                some = some[close >= least - 1e-9]
                if len(some) > k:
                    close = true[r][some] if true is not None else unit[some] @ asked_unit[r]
                    some = some[close >= np.partition(close, -k)[-k] - 1e-9]
                x = raw[some]
                score = (x * y).sum(axis=1) / (np.sqrt((x * x).sum(axis=1)) * np.sqrt((y * y).sum()))
                best = np.lexsort((ids[some], -score))[:k]
                qs += [qid] * len(best)
                ps += ids[some[best]].tolist()
                ss += score[best].tolist()
        return pa.table({"query_id": pa.array(qs, pa.int64()), "_id": pa.array(ps, pa.int64()), "score": pa.array(ss, pa.float64())})

    found = coded.groupBy("_cell", "_block", "_part").cogroup(sent.groupBy("_cell", "_block", "_part")).applyInArrow(search, "query_id bigint, _id bigint, score double")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "_id"))
    best = found.withColumn("rank", place).where(F.col("rank") <= k)
    return best.select("query_id", "rank", F.col("_id").alias(id_col), "score")
