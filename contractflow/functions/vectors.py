"""Native expressions over arrays of doubles, and kernels over blocks of them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column
from pyspark.sql import functions as F


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x * y))


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def squared_distance(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)))


def mean(a: Column) -> Column:
    return total(a) / F.size(a)


#: Rows of one block and of another whose distances are held at once.
STRIP, TILE = 128, 4096


def matrix(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """Arrays of one length as rows of doubles."""
    flat = pc.list_flatten(column).to_numpy(zero_copy_only=False) if isinstance(column, pa.Array) else pc.list_flatten(column).to_numpy()
    return flat.astype(np.float64).reshape(len(column), -1 if len(flat) else 0)


def rows(column: pa.ChunkedArray) -> np.ndarray:
    """Arrays of one length as rows of doubles, NaN where there is none."""
    if not column.null_count:
        return matrix(column)
    nothing = column.is_null().to_numpy()
    v = matrix(column.drop_null())
    out = np.full((len(column), v.shape[1]), np.nan)
    out[~nothing] = v
    return out


def close(a: np.ndarray, b: np.ndarray, eps: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows of a and of b within distance eps, strip by strip: by a product of matrices, in single precision if that tells most, and by the differences where it is too near to eps to tell."""
    na, nb = (np.einsum("ij,ij->i", x, x) for x in (a, b))
    most = np.concatenate([na[np.isfinite(na)], nb[np.isfinite(nb)], [eps * eps]]).max()
    kind, doubt = np.float32, 8 * (a.shape[1] + 8) * 2.0**-24 * most
    if doubt > 0.01 * eps * eps or most > 1e30 or not (np.isfinite(na).all() and np.isfinite(nb).all()):
        kind, doubt = np.float64, 8 * (a.shape[1] + 8) * 2.0**-53 * most
    with np.errstate(invalid="ignore", over="ignore"):
        left = np.concatenate([-2 * a, na[:, None], np.ones((len(a), 1))], axis=1).astype(kind)
        right = np.ascontiguousarray(np.concatenate([b, np.ones((len(b), 1)), nb[:, None] - eps * eps], axis=1).astype(kind).T)
        for low in range(0, len(a), STRIP):
            found = []
            for begin in range(0, len(b), TILE):
                far = left[low : low + STRIP] @ right[:, begin : begin + TILE]
                at = np.flatnonzero(far <= doubt)
                i, j = at // far.shape[1] + low, at % far.shape[1] + begin
                unsure = np.flatnonzero(far.ravel()[at] >= -doubt)
                keep = np.ones(len(at), bool)
                for k in range(0, len(unsure), 100_000):
                    some = unsure[k : k + 100_000]
                    keep[some] = ((a[i[some]] - b[j[some]]) ** 2).sum(1) <= eps * eps
                found.append((i[keep], j[keep]))
            if found:
                yield tuple(np.concatenate(x) for x in zip(*found, strict=True))
