"""Linear maps to k coordinates: rotations, kept coordinates, Fourier, cosine, Haar, wavelets, random axes."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..functions.vectors import matrix, vec_dot, vectors
from .basis import Basis


@dataclass
class LinearMap:
    """z = (x - mean) @ matrix with a d x k matrix of orthonormal columns: what every search and index takes."""

    matrix: np.ndarray
    name: str
    mean: np.ndarray | None = None

    @property
    def d(self) -> int:
        return self.matrix.shape[0]

    @property
    def k(self) -> int:
        return self.matrix.shape[1]

    def apply(self, block: np.ndarray) -> np.ndarray:
        return (block if self.mean is None else block - self.mean) @ self.matrix


def of_basis(basis: Basis, k: int) -> LinearMap:
    return LinearMap(basis.truncate(k), basis.source, basis.mean)


def project(df: DataFrame, to: LinearMap, *, vec: str = "vec", out: str = "z", impl: str = "arrow") -> DataFrame:
    """Adds the reduced vector. Arrow blocks by default; ``native`` stays in the JVM, for few axes.

    The map is d x k numbers: it travels with the tasks.
    """
    if impl == "native":
        x = F.col(vec) if to.mean is None else F.zip_with(F.col(vec), F.array(*(F.lit(float(m)) for m in to.mean)), lambda a, b: a - b)
        axes = (F.array(*(F.lit(float(a)) for a in column)) for column in to.matrix.T)
        return df.withColumn(out, F.array(*(vec_dot(x, a) for a in axes)))
    fields = [f for f in df.schema.fields if f.name != out]
    names = [f.name for f in fields]

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            z = to.apply(matrix(b.column(vec), b.num_rows)) if b.num_rows else np.zeros((0, to.k))
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), vectors(z)], names=[*names, out])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + f", `{out}` array<double>"
    return df.select(*(f"`{n}`" for n in names)).mapInArrow(blocks, schema)


def reconstruct(z: np.ndarray, to: LinearMap) -> np.ndarray:
    back = z @ to.matrix.T
    return back if to.mean is None else back + to.mean


def residual_norm(df: DataFrame, to: LinearMap) -> DataFrame:
    """(vec_id, residual): length of what the map leaves out."""

    def blocks(batches):
        for b in batches:
            x = matrix(b.column("vec"), b.num_rows)
            left = x - reconstruct(to.apply(x), to) if b.num_rows else x
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), pa.array(np.sqrt((left**2).sum(1)) if b.num_rows else np.zeros(0))], names=["vec_id", "residual"])

    return df.select("vec_id", "vec").mapInArrow(blocks, "vec_id long, residual double")


# -- maps from the data's dimensions ---------------------------------------------------------------
def dimension_of(df: DataFrame) -> int:
    row = df.select(F.size("vec").alias("d")).first()
    return row.d if row else 0


def keep_dims(dims: list[int], d: int, name: str = "raw") -> LinearMap:
    return LinearMap(np.eye(d)[:, dims], name)


def dimension_stats(df: DataFrame) -> DataFrame:
    """(pos, variance, energy) of each coordinate: one partial aggregate."""
    return df.select(F.posexplode("vec").alias("pos", "v")).groupBy("pos").agg(F.var_pop("v").alias("variance"), F.avg(F.col("v") * F.col("v")).alias("energy"))


def _picked(df: DataFrame, full: LinearMap | None, k: int, pick: str) -> list[int]:
    if pick == "first":
        return list(range(k))
    if pick not in ("variance", "energy"):
        raise ValueError("pick is variance, energy or first")
    rows = df if full is None else project(df.select("vec_id", "vec"), full).select("vec_id", F.col("z").alias("vec"))
    return [r.pos for r in dimension_stats(rows).orderBy(F.desc(F.round(pick, 12)), "pos").limit(k).collect()]


def most_varying_dims(df: DataFrame, k: int) -> LinearMap:
    """The k raw coordinates of greatest variance, ties by position."""
    return keep_dims(_picked(df, None, k, "variance"), dimension_of(df), "most varying")


def fourier_matrix(d: int) -> np.ndarray:
    """Orthonormal real Fourier coordinates: constant, cosine and sine of each frequency, and for even d the last."""
    t = np.arange(d)
    columns = [np.full(d, 1 / np.sqrt(d))]
    for f in range(1, (d - 1) // 2 + 1):
        columns += [np.sqrt(2 / d) * np.cos(2 * np.pi * f * t / d), -np.sqrt(2 / d) * np.sin(2 * np.pi * f * t / d)]
    if d % 2 == 0 and d > 1:
        columns.append(np.where(t % 2 == 0, 1.0, -1.0) / np.sqrt(d))
    return np.array(columns).T


def cosine_matrix(d: int) -> np.ndarray:
    """Orthonormal DCT-II."""
    t = np.arange(d)
    m = np.cos(np.pi * (2 * t[:, None] + 1) * t[None, :] / (2 * d)) * np.sqrt(2 / d)
    m[:, 0] = 1 / np.sqrt(d)
    return m


#: Low-pass taps of the orthonormal wavelets.
HAAR_TAPS = (0.5**0.5, 0.5**0.5)
FOUR_TAPS = tuple((a + b * 3**0.5) / (4 * 2**0.5) for a, b in ((1, 1), (3, 1), (3, -1), (1, -1)))


def wavelet_matrix(d: int, taps: tuple[float, ...] = HAAR_TAPS) -> np.ndarray:
    """d x p orthonormal wavelet coordinates (p: next power of two; vectors are padded with zeros), coarse first."""
    p = 1 << max(d - 1, 0).bit_length()
    low = np.array(taps)
    high = low[::-1] * np.where(np.arange(len(low)) % 2 == 0, 1.0, -1.0)
    smooth, details, n = np.eye(p), [], p
    while n > 1 and n >= len(taps):
        step = np.zeros((n, n))
        for i in range(n // 2):
            for j, (a, b) in enumerate(zip(low, high, strict=True)):
                step[i, (2 * i + j) % n] += a
                step[n // 2 + i, (2 * i + j) % n] += b
        both = step @ smooth
        smooth, detail = both[: n // 2], both[n // 2 :]
        details.insert(0, detail)
        n //= 2
    return np.vstack([smooth, *details]).T[:d]


def _chosen(df: DataFrame, full: np.ndarray, k: int, pick: str, name: str) -> LinearMap:
    return LinearMap(full[:, _picked(df, LinearMap(full, name), k, pick)], f"{name} {pick}")


def fourier(df: DataFrame, k: int, pick: str = "variance") -> LinearMap:
    """Fourier coordinates: of greatest variance over the data, of greatest energy, or the first."""
    return _chosen(df, fourier_matrix(dimension_of(df)), k, pick, "fourier")


def cosine(df: DataFrame, k: int, pick: str = "variance") -> LinearMap:
    return _chosen(df, cosine_matrix(dimension_of(df)), k, pick, "cosine")


def haar(df: DataFrame, k: int, pick: str = "variance") -> LinearMap:
    return _chosen(df, wavelet_matrix(dimension_of(df)), k, pick, "haar")


def wavelet(df: DataFrame, taps: tuple[float, ...], k: int, pick: str = "variance") -> LinearMap:
    return _chosen(df, wavelet_matrix(dimension_of(df), taps), k, pick, "wavelet")


def random_axes(d: int, k: int, seed: int = 0) -> LinearMap:
    """Random orthonormal axes: a control."""
    return LinearMap(np.linalg.qr(np.random.default_rng(seed).normal(size=(d, k)))[0], "random")
