"""Projection directions: unit columns, scaled to integers so that results don't depend on the order of sums."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Units of a feature and of a coefficient.
SCALE = 1_000_000
#: Coefficients that travel inside the plan at most.
MAX_COEFFICIENTS = 8_000_000


@dataclass(frozen=True)
class Directions:
    """``coef[trial, dim]`` is a direction of ``n`` integers in units of 1/SCALE."""

    coef: np.ndarray

    @property
    def trials(self) -> int:
        return self.coef.shape[0]

    @property
    def dims(self) -> int:
        return self.coef.shape[1]

    @property
    def n(self) -> int:
        return self.coef.shape[2]

    def flat(self) -> np.ndarray:
        return self.coef.reshape(self.trials * self.dims, self.n)


def random_directions(n: int, r: int, trials: int = 1, seed: int = 7, kind: str = "gaussian") -> Directions:
    """``gaussian`` or ``sphere-uniform`` (the same law after scaling), ``sign``, ``sparse-sign``, ``orthonormal``, ``identity``."""
    if kind == "identity":
        return Directions(np.broadcast_to(np.eye(n, dtype=np.int64) * SCALE, (trials, n, n)).copy())
    if trials * r * n > MAX_COEFFICIENTS:
        raise ValueError(f"{trials * r * n} coefficients; take fewer trials at once")
    rng = np.random.default_rng(seed)
    if kind in ("gaussian", "sphere-uniform"):
        a = rng.standard_normal((trials, r, n))
    elif kind == "sign":
        a = rng.choice([-1.0, 1.0], (trials, r, n))
    elif kind == "sparse-sign":
        a = rng.choice([-1.0, 0.0, 1.0], (trials, r, n), p=[1 / 6, 2 / 3, 1 / 6])
        a[..., 0] += np.where((a == 0).all(-1), 1.0, 0.0)
    elif kind == "orthonormal":
        if r > n:
            raise ValueError("no more than n orthonormal directions")
        a = np.stack([np.linalg.qr(rng.standard_normal((n, r)))[0].T for _ in range(trials)])
    else:
        raise ValueError(kind)
    a /= np.linalg.norm(a, axis=-1, keepdims=True)
    return Directions(np.rint(a * SCALE).astype(np.int64))


def long_array(values) -> Column:
    """A literal array of integers as one foldable expression, however long."""
    return F.split(F.lit(",".join(map(str, np.asarray(values).tolist()))), ",").cast("array<bigint>") if len(values) else F.expr("cast(array() as array<bigint>)")


def int_array(values) -> Column:
    return long_array(values).cast("array<int>")
