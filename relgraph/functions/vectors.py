"""Vector columns (ARRAY<DOUBLE>) as built-in expressions: everything here stays inside generated code."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def type_code(name: str) -> int:
    """A small stable number for a name."""
    return sum((i + 1) * ord(c) for i, c in enumerate(name)) % 97


def hashed_vector(type_name: str, node_id: Column, dim: int) -> Column:
    """Start of a learnable row: multiples of 1/64 in [-8/64, 8/64] from (type, id, dimension); dyadic, so that sums are exact."""
    code = type_code(type_name)
    return F.array(*[((F.pmod(node_id * (3 + 2 * (j % 8)) + code + 7 * j, F.lit(17)) - 8) / F.lit(64.0)).cast("double") for j in range(dim)])


def hashed_vector_sql(type_name: str, node_id: str, dim: str) -> str:
    """The same as SQL for one dimension."""
    return f"((({node_id}) * (3 + 2 * (({dim}) % 8)) + {type_code(type_name)} + 7 * ({dim})) % 17 - 8) / CAST(64 AS DOUBLE)"


def weight(rel: int, layer: int, i: int, j: int) -> float:
    """Dyadic test weights: multiples of 1/64 in [-6/64, 6/64]."""
    return ((31 * i + 17 * j + 7 * rel + 3 * layer) % 13 - 6) / 64


def weight_matrix(rel: int, layer: int, rows: int, cols: int) -> np.ndarray:
    return np.array([[weight(rel, layer, i, j) for j in range(cols)] for i in range(rows)])


def dim_of(vector: Column, n: int) -> list[Column]:
    return [vector[i] for i in range(n)]


def vector_sum(vector: Column, n: int) -> Column:
    """Aggregate: element-wise sum, one codegen sum per dimension, combined before the shuffle."""
    return F.array(*[F.sum(vector[i]) for i in range(n)])


def vector_mean(vector: Column, n: int) -> Column:
    return F.array(*[F.sum(vector[i]) / F.count(F.lit(1)) for i in range(n)])


def vector_max(vector: Column, n: int) -> Column:
    return F.array(*[F.max(vector[i]) for i in range(n)])


def matmul(vector: Column, w: np.ndarray) -> Column:
    """Row vector times a small constant matrix, unrolled."""
    rows, cols = w.shape
    out = []
    for j in range(cols):
        terms = [vector[i] * F.lit(float(w[i, j])) for i in range(rows) if w[i, j]]
        total = F.lit(0.0)
        for t in terms:
            total = total + t
        out.append(total)
    return F.array(*out)


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def relu(vector: Column) -> Column:
    return F.transform(vector, lambda x: F.greatest(x, F.lit(0.0)))


def leaky(x: Column, slope: float = 0.2) -> Column:
    return F.when(x > 0, x).otherwise(x * slope)


def zeros(n: int) -> Column:
    return F.array(*[F.lit(0.0)] * n)


def add(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def long_form(frame, key: Sequence[str], vector: str = "h", digits: int | None = 6):
    """(key..., dim, val): what is compared with SQL; the small shift keeps exact ties from rounding both ways."""
    flat = frame.select(*key, F.posexplode(vector).alias("dim", "val"))
    return flat.withColumn("val", F.round(F.col("val") + 1e-9, digits) + 0.0) if digits is not None else flat
