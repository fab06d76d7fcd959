"""All pairs of vectors of at least some cosine, exactly: blocks of vectors are rows of bytes, and a pair of rows is a matrix product."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, FloatType

from starweave.plans.scratch import materialize, ship

#: Blocks and numbers that a packed row holds at most, packed rows that a task holds of either side about, pairs compared again at once,
#: vectors that a block is multiplied with at once (the products then stay in a core's cache).
BLOCKS, NUMBERS, ROWS, AGAIN, TILE = 16, 1 << 20, 16, 100_000, 500


def packed(vectors: DataFrame, block: int) -> DataFrame:
    """(width, ids, numbers): up to ``BLOCKS * block`` vectors of one width in a row, from (id, v). Null ids, null or empty vectors
    and those with null numbers are in no pair, and so in no row."""
    kind = vectors.schema["v"].dataType
    single = isinstance(kind, ArrayType) and isinstance(kind.elementType, FloatType)
    number = np.float32 if single else np.float64

    def rows(batches):
        held: dict[int, list] = {}

        def row(width: int, upto: int) -> pa.RecordBatch:
            ids, numbers = (np.concatenate(x) for x in zip(*held.pop(width)))
            if upto < len(ids):
                held[width] = [(ids[upto:], numbers[upto:])]
            cells = [width], [ids[:upto].tobytes()], [np.ascontiguousarray(numbers[:upto], number).tobytes()]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cells, (pa.int32(), pa.binary(), pa.binary()))], names=["width", "ids", "numbers"])

        for batch in batches:
            widths = np.asarray(batch.column(1).value_lengths())
            for width in np.unique(widths).tolist():
                of = batch.filter(pa.array(widths == width))
                held.setdefault(width, []).append((of.column(0).to_numpy(zero_copy_only=False), of.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, width)))
                full = max(1, min(BLOCKS * block, NUMBERS // width))
                while sum(len(x) for x, _ in held.get(width, ())) >= full:
                    yield row(width, full)
        for width in list(held):
            yield row(width, max(1, min(BLOCKS * block, NUMBERS // width)))

    ship(vectors.sparkSession)
    whole = vectors.select(F.col("id").cast("long").alias("id"), F.col("v").cast("array<float>" if single else "array<double>").alias("v"))
    return whole.filter("id is not null and size(v) > 0 and not exists(v, x -> x is null)").mapInArrow(rows, "width int, ids binary, numbers binary")


def _unpack(width: int, ids, numbers) -> tuple[np.ndarray, ...]:
    """Ids, numbers, norms as sums in the order of the numbers, and unit vectors of single precision."""
    ids = np.frombuffer(ids, np.int64)
    v = np.frombuffer(numbers, np.float32 if len(numbers) == 4 * width * len(ids) else np.float64).reshape(-1, width).astype(np.float64)
    norm = np.zeros(len(ids))
    for x in v.T:
        norm += x * x
    norm = np.sqrt(norm)
    return ids, v, norm, (v / norm[:, None]).astype(np.float32)


def _places(found: np.ndarray) -> np.ndarray:
    """Where a table of few true values has them, row by row: eight cells are looked at together."""
    flat = found.ravel()
    whole = len(flat) // 8 * 8
    at = (np.flatnonzero(flat[:whole].view(np.uint64))[:, None] * 8 + np.arange(8)).ravel()
    return np.concatenate((at[flat[at]], whole + np.flatnonzero(flat[whole:])))


def pairs_of(a: tuple, b: tuple, same: bool, block: int, least: float):
    """Positions (of a, of b) with a cosine of ``least`` or more, by block of ``a``. Products of single precision decide what is further
    from ``least`` than they can be wrong; the rest are dot / (norm * norm) in double precision. As in SQL, no number (the cosine of a
    zero vector) is above all."""
    (_, v, norm, unit), (_, w, other, unit_b) = a, b
    wrong = (v.shape[1] + 8) * 2.0**-23
    for start in range(0, len(v), block):
        rows = unit[start : start + block]
        xs, ys, sure = [], [], []
        for left in range(start // TILE * TILE if same else 0, len(w), TILE):
            near = rows @ unit_b[left : left + TILE].T
            at = _places(~(near < np.float32(least - wrong)))
            x, y = np.divmod(at, near.shape[1])
            xs, ys, sure = [*xs, x + start], [*ys, y + left], [*sure, near.ravel()[at] > np.float32(least + wrong)]
        x, y, ok = np.concatenate(xs), np.concatenate(ys), np.concatenate(sure)
        if same:
            x, y, ok = x[x < y], y[x < y], ok[x < y]
        again = np.flatnonzero(~ok)
        for at in range(0, len(again), AGAIN):
            i = again[at : at + AGAIN]
            dot = np.zeros(len(i))
            for d in range(v.shape[1]):
                dot += v[x[i], d] * w[y[i], d]
            ok[i] = ~(dot / (norm[x[i]] * other[y[i]]) < least)
        yield x[ok], y[ok]


def cosine_pairs(vectors: DataFrame, least: float, block: int) -> DataFrame:
    """(src, dst), src < dst, of the rows (id, v) with other ids, vectors of one width and a cosine of ``least`` or more.

    Every packed row meets every other once. What moves is the packed table, about a sixteenth of its rows' number of times; a task
    holds ``ROWS`` rows of one side and compares about ``block`` vectors at once with those of a row."""
    spark = vectors.sparkSession
    rows = materialize(packed(vectors, block).withColumn("i", F.monotonically_increasing_id()), "vectors")
    n = rows.count()
    parts = max(1, min(n, max(-(-n // ROWS), int((4 * spark.sparkContext.defaultParallelism) ** 0.5))))

    def found(batches):
        with np.errstate(all="ignore"):
            now, a = None, None
            for batch in batches:
                i, j, width, other = (c.to_numpy() for c in batch.columns[:4])
                for r in range(batch.num_rows):
                    if width[r] != other[r]:
                        continue
                    if now != i[r]:
                        now, a = i[r], _unpack(int(width[r]), *(batch.column(c)[r].as_buffer() for c in (4, 5)))
                    b = a if i[r] == j[r] else _unpack(int(width[r]), *(batch.column(c)[r].as_buffer() for c in (6, 7)))
                    for x, y in pairs_of(a, b, i[r] == j[r], block, least):
                        x, y = a[0][x], b[0][y]
                        x, y = x[x != y], y[x != y]
                        if len(x):
                            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["src", "dst"])

    a, b = (rows.repartition(parts).select(*[F.col(c).alias(f"{c}_{side}") for c in ("i", "width", "ids", "numbers")]) for side in "ab")
    both = a.hint("shuffle_replicate_nl").join(b, F.col("i_a") <= F.col("i_b"))
    return both.select("i_a", "i_b", "width_a", "width_b", "ids_a", "numbers_a", "ids_b", "numbers_b").mapInArrow(found, "src long, dst long")
