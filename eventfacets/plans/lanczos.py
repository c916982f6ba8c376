"""Leading singular vectors of a sparse matrix of any height, by block Lanczos whose products are passes over its cells.

The driver holds vectors as long as the matrix's shorter side only, and no Gram matrix is ever made.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventfacets.plans.tensor import encode_mode
from eventfacets.scratch import settle
from eventfacets.ship import ship_package

#: Cells of a packed block, entries of a vector that are summed together, and bytes of the driver's basis.
BLOCK, CHUNK, BASIS_BYTES = 1_000_000, 8_192, 128 << 20


def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Cells (r, c, x) in the order of r as blocks of whole rows: their r and lengths, and all c and x, as bytes."""
    held, n = [], 0

    def block(r: np.ndarray, c: np.ndarray, x: np.ndarray) -> pa.RecordBatch:
        rows, lengths = np.unique(r, return_counts=True)
        parts = rows.astype("<i8"), lengths.astype("<i8"), c.astype("<i4"), x.astype("<f8")
        return pa.RecordBatch.from_arrays([pa.array([p.tobytes()], pa.binary()) for p in parts], names=["r", "m", "c", "x"])

    for b in batches:
        if not b.num_rows:
            continue
        held.append([b.column(i).to_numpy(zero_copy_only=False) for i in range(3)])
        n += b.num_rows
        if n >= BLOCK:
            r, c, x = (np.concatenate(p) for p in zip(*held))
            whole = int(np.searchsorted(r, r[-1]))  # the last row may go on in the next batch
            held, n = [[r[whole:], c[whole:], x[whole:]]], len(r) - whole
            if whole:
                yield block(r[:whole], c[:whole], x[:whole])
    if n:
        yield block(*(np.concatenate(p) for p in zip(*held)))


def unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    for b in batches:
        for row in zip(*(b.column(i) for i in range(4))):
            yield tuple(np.frombuffer(v.as_buffer(), t) for v, t in zip(row, ("<i8", "<i8", "<i4", "<f8")))


def _times(lengths: np.ndarray, c: np.ndarray, x: np.ndarray, v: np.ndarray) -> np.ndarray:
    """The block's rows times v, column by column of v."""
    starts = np.cumsum(lengths) - lengths
    return np.column_stack([np.add.reduceat(x * v[c, j], starts) for j in range(v.shape[1])])


def gram_product(packed: DataFrame, parts: int) -> Callable[[np.ndarray], np.ndarray]:
    """v -> sum over rows of row' * (row * v): one pass. Tasks send their sums in chunks, which are added in the order of the tasks."""
    spark = packed.sparkSession

    def product(v: np.ndarray) -> np.ndarray:
        size, width = v.shape
        sent = spark.sparkContext.broadcast(v)

        def partial(batches):
            v, total = sent.value, np.zeros((size, width))
            for _, lengths, c, x in unpacked(batches):
                z = _times(lengths, c, x, v)
                for j in range(width):
                    total[:, j] += np.bincount(c, x * np.repeat(z[:, j], lengths), size)
            task = TaskContext.get().partitionId()
            for at in range(0, size, CHUNK):
                yield pa.RecordBatch.from_arrays([pa.array([at // CHUNK]), pa.array([task]), pa.array([total[at : at + CHUNK].tobytes()], pa.binary())], names=["chunk", "task", "part"])

        def add(batches):
            sums: dict[int, np.ndarray] = {}
            for b in batches:
                for chunk, part in zip(b.column(0).to_pylist(), b.column(2)):
                    one = np.frombuffer(part.as_buffer())
                    sums[chunk] = sums[chunk] + one if chunk in sums else one
            for chunk, total in sums.items():
                yield pa.RecordBatch.from_arrays([pa.array([chunk]), pa.array([total.tobytes()], pa.binary())], names=["chunk", "total"])

        try:
            rows = packed.mapInArrow(partial, "chunk long, task long, part binary").repartition(min(parts, -(-size // CHUNK)), "chunk").sortWithinPartitions("chunk", "task")
            got = sorted((r.chunk, r.total) for r in rows.mapInArrow(add, "chunk long, total binary").collect())
        finally:
            sent.destroy()
        if not got:
            return np.zeros((size, width))
        return np.concatenate([np.frombuffer(t).reshape(-1, width) for _, t in got])

    return product


def leading(product: Callable[[np.ndarray], np.ndarray], size: int, rank: int, width: int = 16, tolerance: float = 1e-10, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """The greatest eigenvalues of a symmetric positive operator and their vectors, by block Lanczos with thick restarts.

    It goes on until each residual is below tolerance times the greatest value, however many passes that takes.
    """
    rank, width = min(rank, size), min(max(width, 2 * rank), size)
    most = max(6 * width, BASIS_BYTES // (8 * size))  # columns of the basis before a restart
    block = np.linalg.qr(np.random.default_rng(seed).standard_normal((size, width)))[0]
    basis, small = np.zeros((size, 0)), np.zeros((0, 0))
    while True:
        image = product(block)
        old, basis = basis.shape[1], np.column_stack([basis, block])
        across = basis.T @ image  # the operator on the basis, one block column more
        grown = np.zeros((basis.shape[1],) * 2)
        grown[:old, :old], grown[:, old:], grown[old:, :] = small, across, across.T
        small = (grown + grown.T) / 2
        values, turn = np.linalg.eigh(small)
        values, turn = values[::-1], turn[:, ::-1]
        rest = image - basis @ across
        rest -= basis @ (basis.T @ rest)
        left, lengths, right = np.linalg.svd(rest, full_matrices=False)
        fresh = min(int((lengths > 1e-13 * values[0]).sum()), size - basis.shape[1])
        # Of the basis only the last block leads out of it.
        errors = np.linalg.norm(lengths[:fresh, None] * right[:fresh] @ turn[old:, :rank], axis=0)
        if not fresh or errors.max() <= tolerance * values[0]:
            return np.maximum(values[:rank], 0.0), basis @ turn[:, :rank]
        block = np.linalg.qr(left[:, :fresh] - basis @ (basis.T @ left[:, :fresh]))[0]
        if basis.shape[1] + fresh > most:
            keep = most // 3
            basis, small = basis @ turn[:, :keep], np.diag(values[:keep])


def left_vectors(cells: DataFrame, mode: str, others: tuple[str, ...], rank: int) -> DataFrame:
    """id, v: the leading left singular vectors of the matrix of a mode's values by all others, each with its largest entry positive.

    Vectors beyond the matrix's rank are zero. The driver holds vectors of the shorter side, values of the mode or
    combinations of the others.
    """
    spark = cells.sparkSession
    ship_package(spark)
    rows = cells.dropna(subset=[mode, *others]).select(F.col(mode).alias("value"), F.struct(*others).alias("combination"), F.col("x").cast("double").alias("x"))
    ids, combinations = (settle(encode_mode(rows, c), "dictionary") for c in ("value", "combination"))
    ids, combinations = ids.toDF("value", "of_id"), combinations.toDF("combination", "of_combination")
    n, p = ids.count(), combinations.count()
    if not n:
        return spark.createDataFrame([], f"id {dict(cells.dtypes)[mode]}, v array<double>")
    long, short, size = ("of_id", "of_combination", p) if p <= n else ("of_combination", "of_id", n)
    coded = rows.join(ids, "value").join(combinations, "combination").select(F.col(long).alias("r"), F.col(short).cast("int").alias("c"), "x")
    parts = max(spark.sparkContext.defaultParallelism, -(-rows.count() // BLOCK))
    packed = settle(coded.repartition(parts, "r").sortWithinPartitions("r", "c").mapInArrow(pack, "r binary, m binary, c binary, x binary"), "packed")
    values, v = leading(gram_product(packed, parts), size, rank)
    sent = spark.sparkContext.broadcast(v)

    def right(batches):  # of the values' own vectors: rows of the driver's
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(list(sent.value[b.column(0).to_numpy()]), pa.list_(pa.float64()))], names=["of_id", "v"])

    def left(batches):  # of the combinations' vectors: the matrix times them, over the singular values
        scale = np.divide(1.0, np.sqrt(values), out=np.zeros_like(values), where=values > 1e-12 * values.max())
        for r, lengths, c, x in unpacked(batches):
            yield pa.RecordBatch.from_arrays([pa.array(r), pa.array(list(_times(lengths, c, x, sent.value) * scale), pa.list_(pa.float64()))], names=["of_id", "v"])

    found = (packed.mapInArrow(left, "of_id long, v array<double>") if short == "of_combination" else ids.select("of_id").mapInArrow(right, "of_id long, v array<double>")).join(ids, "of_id").select(F.col("value").alias("id"), "v")
    found = settle(found, "vectors", replaces=[packed])
    at = [F.get("v", F.lit(r)) for r in range(v.shape[1])]
    largest = found.agg(*(F.min_by(a, F.struct(-F.abs(a), "id")) for a in at)).first()
    return found.select("id", F.array(*(-a if top < 0 else a for a, top in zip(at, largest))).alias("v"))
