"""Dot products and cosine of arrays, and sparse dot products of long-form vectors."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    return F.try_divide(dot(a, b), norm(a) * norm(b))


def _added(x: np.ndarray) -> np.ndarray:
    """Sums of rows from the first element on, the order of SQL engines."""
    return np.cumsum(x, axis=1)[:, -1]


def _by_length(v: pa.ListArray) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Places and matrix of the vectors of each length; null and empty vectors and those with a null element are left out."""
    size, flat = v.value_lengths().fill_null(0).to_numpy(), v.flatten()
    start, own = np.cumsum(size) - size, size.copy()
    own[np.repeat(np.arange(len(size)), size)[flat.is_null().to_numpy(zero_copy_only=False)]] = 0
    values = flat.to_numpy(zero_copy_only=False).astype(float)
    return {int(n): (at := np.flatnonzero(own == n), values[start[at][:, None] + np.arange(n)]) for n in np.unique(own[own > 0])}


def _cosines(x: np.ndarray, y: np.ndarray, digits: int) -> np.ndarray:
    """Rounded cosines of all rows of x with all rows of y, half away from zero; NaN where a norm is 0.

    A matrix product adds in an order of its own, so values too near to a half for its error are made again in order.
    """
    scale = 10.0**digits
    xx, yy = _added(x * x), _added(y * y)
    with np.errstate(all="ignore"):
        c = (x * (scale / np.sqrt(xx))[:, None]) @ (y / np.sqrt(yy)[:, None]).T
        out = np.rint(c)
        c -= out
        i, j = np.nonzero(np.abs(c, out=c) > 0.5 - 4 * x.shape[1] * np.finfo(float).eps * scale)
        if len(i):
            again = np.clip(_added(x[i] * y[j]) / np.sqrt(xx[i] * yy[j]), -1, 1) * scale
            whole = np.trunc(again)
            out[i, j] = whole + np.copysign(np.abs(again - whole) >= 0.5, again)
        out /= scale
    out += 0.0
    return out


def cosines_of_blocks(cells: DataFrame, digits: int, most: int = 1 << 17) -> DataFrame:
    """a, b, cosine of each row and query of the cells of ``joins.block_pairs``, whose structs are a name and a vector.

    One matrix product for ``most`` pairs. Pairs with a vector that is null, empty or has a null element, and pairs of
    vectors of different lengths, have a null cosine; NaN where a norm is 0.
    """

    def run(batches):
        for batch in batches:
            for p, q in zip(batch.column("_p"), batch.column("_q"), strict=True):
                (a, v), (b, w) = (x.values.flatten() for x in (p, q))
                of_q, step = _by_length(w), max(1, most // len(b))
                for k in range(0, len(a), step):
                    some = a[k : k + step]
                    c, known = np.empty((len(some), len(b))), np.zeros((len(some), len(b)), bool)
                    for n, (at, x) in _by_length(v[k : k + step]).items():
                        if n in of_q:
                            cell = np.ix_(at, of_q[n][0])
                            c[cell], known[cell] = _cosines(x, of_q[n][1], digits), True
                    row, column = np.repeat(np.arange(len(some)), len(b)), np.tile(np.arange(len(b)), len(some))
                    yield pa.RecordBatch.from_arrays([some.take(pa.array(row)), b.take(pa.array(column)), pa.array(c.ravel(), mask=None if known.all() else ~known.ravel())], names=["a", "b", "cosine"])

    a, b = (cells.schema[c].dataType.elementType.fields[0].dataType.simpleString() for c in ("_p", "_q"))
    return cells.select("_p", "_q").mapInArrow(run, f"a {a}, b {b}, cosine double")


def sparse_cosine(left: DataFrame, right: DataFrame, left_id: str, right_id: str, on: list[str], value: str = "w") -> DataFrame:
    """Cosine of two tables of sparse vectors in long form; only pairs with a common coordinate appear."""
    size = lambda df, i: df.groupBy(i).agg(F.sqrt(F.sum(F.col(value) ** 2)).alias("norm"))
    a = left.select(left_id, *on, F.col(value).alias("x"))
    b = right.select(right_id, *on, F.col(value).alias("y"))
    dots = a.join(b, on).groupBy(left_id, right_id).agg(F.sum(F.col("x") * F.col("y")).alias("dot"))
    out = dots.join(size(left, left_id).withColumnRenamed("norm", "nx"), left_id).join(size(right, right_id).withColumnRenamed("norm", "ny"), right_id)
    return out.select(left_id, right_id, F.try_divide("dot", F.col("nx") * F.col("ny")).alias("cosine"))
