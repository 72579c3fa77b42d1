"""Krylov-Schur eigensolver (thick restarts), its block and nonsymmetric forms, and LOBPCG.

Vectors live in one frame (i, q: array of basis values), a row per vertex; the driver only sees
projections of the size of the basis. Each step is one product, two passes of dot products over
the basis, and one materialised frame.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.mixing import mix
from ..session import discard, materialize
from .iterative import Product


@dataclass
class EigenResult:
    values: np.ndarray
    vectors: DataFrame  # i, u: array with one value per eigenpair
    residuals: np.ndarray
    n_spmv: int
    restarts: int
    seconds: float
    seconds_spmv: float
    history: list[float] = field(default_factory=list)


def start_vector(vertices: DataFrame, seed: int = 1) -> Column:
    return mix(F.col("i"), seed) / F.lit(float(2**30)) - 1.0


def dots(frame: DataFrame, m: int, column: str = "y") -> np.ndarray:
    """Inner products of the m basis vectors with a column: one partial aggregate, m numbers to the driver."""
    row = frame.agg(F.array(*[F.sum(F.get("q", F.lit(k)) * F.col(column)) for k in range(m)]).alias("h"), F.sum(F.col(column) ** 2).alias("s")).first()
    return np.array([*(row["h"] or [])], float), float(row["s"] or 0.0)


def minus(column: str, h: np.ndarray) -> Column:
    """column - sum of h_k q_k."""
    out = F.col(column)
    for k, c in enumerate(h.tolist()):
        out = out - F.lit(c) * F.get("q", F.lit(k))
    return out


def orthogonalise(frame: DataFrame, m: int) -> tuple[DataFrame, np.ndarray, float]:
    """(frame with y orthogonal to the basis, coefficients, norm of y): Gram-Schmidt applied twice."""
    h, _ = dots(frame, m)
    g, s = dots(frame.withColumn("y", minus("y", h)), m)
    # the basis is orthonormal, so the second pass takes exactly g off the norm
    return frame.withColumn("y", minus("y", h + g)), h + g, float(np.sqrt(max(s - float(g @ g), 0.0)))


def rotate(basis: DataFrame, s: np.ndarray) -> DataFrame:
    """Basis times a small matrix (rows: old vectors, columns: new ones)."""
    fresh = [sum((F.lit(float(s[k, c])) * F.get("q", F.lit(k)) for k in range(s.shape[0])), F.lit(0.0)) for c in range(s.shape[1])]
    return basis.select("i", F.array(*fresh).alias("q"))


def krylov_schur(apply: Product, vertices: DataFrame, k: int = 10, tol: float = 1e-3, max_basis: int = 30, seed: int = 1, max_restarts: int = 60, symmetric: bool = True) -> EigenResult:
    """The k largest eigenpairs (algebraically; for ``symmetric=False`` of largest real part, from a full projection)."""
    began, spent, n_spmv = time.time(), 0.0, 0
    basis = vertices.select("i", start_vector(vertices, seed).alias("y"), F.array().cast("array<double>").alias("q"))
    norm = float(np.sqrt(basis.agg(F.sum(F.col("y") ** 2)).first()[0] or 0.0))
    n = vertices.count()
    k, max_basis = min(k, n), min(max_basis, n)
    basis = materialize(basis.select("i", F.array(F.col("y") / norm).alias("q")), "basis")
    h = np.zeros((0, 0))
    history: list[float] = []
    m, restarts = 1, 0
    while True:
        beta = 0.0
        while m <= max_basis:
            t = time.time()
            y = apply(basis.select("i", F.get("q", F.lit(m - 1)).alias("x"))).withColumnRenamed("x", "y")
            met = materialize(basis.join(y, "i", "left").select("i", "q", F.coalesce("y", F.lit(0.0)).alias("y")), "basis")
            spent, n_spmv = spent + time.time() - t, n_spmv + 1
            met2, c, beta = orthogonalise(met, m)
            grown = np.zeros((m, m))
            grown[: m - 1, : m - 1] = h
            grown[:, m - 1] = c
            if symmetric:
                grown[m - 1, :] = c
            elif m > 1:
                grown[m - 1, : m - 1] = tail
            h = grown
            tail = np.zeros(m)
            tail[m - 1] = beta
            if beta < 1e-10 or m == max_basis:
                break
            basis, m = materialize(met2.select("i", F.concat("q", F.array(F.col("y") / beta)).alias("q")), "basis"), m + 1
        if symmetric:
            theta, s = np.linalg.eigh(h)
            order = np.argsort(-theta)
        else:
            theta, s = np.linalg.eig(h)
            order = np.argsort(-theta.real)
        take = order[:k]
        residual = np.abs(beta * s[m - 1, take])
        history.append(float(residual.max()))
        done = (residual <= tol * np.maximum(np.abs(theta[take]), 1e-12)).all() or beta < 1e-10 or restarts >= max_restarts
        if done:
            vec = rotate(basis, s[:, take].real)
            return EigenResult(theta[take].real, materialize(vec.withColumnRenamed("q", "u"), "vectors"), residual, n_spmv, restarts, time.time() - began, spent, history)
        # restart: the wanted pairs and a few more, then the last residual as the next vector
        keep = min(k + max(3, (max_basis - k) // 3), m - 1)
        if symmetric:
            s_keep = s[:, order[:keep]]
            h = np.diag(theta[order[:keep]])
        else:
            some = s[:, order[:keep]]
            some = np.concatenate([some.real, some.imag[:, np.abs(some.imag).max(axis=0) > 1e-12]], axis=1)
            u, size, _ = np.linalg.svd(some, full_matrices=False)
            s_keep = u[:, size > 1e-10 * size.max()]
            keep = s_keep.shape[1]
            h = s_keep.T @ h @ s_keep
        coupling = beta * s_keep[m - 1, :]
        fresh = rotate(met2, s_keep).withColumnRenamed("q", "head").join(met2.select("i", (F.col("y") / beta).alias("last")), "i")
        basis = materialize(fresh.select("i", F.concat("head", F.array("last")).alias("q")), "basis")
        m, restarts = keep + 1, restarts + 1
        tail = coupling


def eigen_residuals(apply: Product, result: EigenResult) -> list[float]:
    """Norm of A u - value u over that of u, per pair, from products with the returned vectors."""
    out = []
    for k, value in enumerate(result.values.tolist()):
        u = result.vectors.select("i", F.get("u", F.lit(k)).alias("x"))
        y = apply(u).withColumnRenamed("x", "y")
        r, s = u.join(y, "i", "left").fillna(0.0, ["y"]).agg(F.sum((F.col("y") - value * F.col("x")) ** 2), F.sum(F.col("x") ** 2)).first()
        out.append(float(np.sqrt(r / s)))
    return out


def orthogonality(result: EigenResult) -> float:
    """Largest entry of U'U - I."""
    m = len(result.values)
    pairs = [(a, b) for a in range(m) for b in range(a, m)]
    row = result.vectors.agg(*[F.sum(F.get("u", F.lit(a)) * F.get("u", F.lit(b))) for a, b in pairs]).first()
    return max(abs(row[k] - (a == b)) for k, (a, b) in enumerate(pairs))


def block_krylov(apply: Product, vertices: DataFrame, k: int = 4, block: int = 2, tol: float = 1e-3, max_basis: int = 40, seed: int = 1, max_restarts: int = 40) -> EigenResult:
    """Block variant: ``block`` products per step, orthogonalised together; finds repeated eigenvalues up to the block size."""
    began, n_spmv = time.time(), 0
    n = vertices.count()
    max_basis = min(max_basis, n)
    q = vertices.select("i", F.array(*[start_vector(vertices, seed + 11 * b) for b in range(block)]).alias("q"))
    restarts = 0
    while True:
        basis = materialize(q, "block")
        m = len(basis.first()["q"])
        basis = materialize(rotate(basis, _orthonormal(_gram(basis, m))), "block")
        m = len(basis.first()["q"])
        fresh = m
        while True:  # apply the operator to the newest vectors, orthogonalise twice, append
            add = None
            for c in range(m - fresh, m):
                y = apply(basis.select("i", F.get("q", F.lit(c)).alias("x"))).select("i", F.col("x").alias(f"y{c}"))
                n_spmv += 1
                add = y if add is None else add.join(y, "i", "full")
            cols = [f"y{c}" for c in range(m - fresh, m)]
            grown = basis.join(add, "i", "left").select("i", F.concat("q", F.array(*[F.coalesce(c, F.lit(0.0)) for c in cols])).alias("q"))
            grown = materialize(grown, "block")
            if m + fresh > max_basis:
                break
            g = _gram(grown, m + fresh)
            grown = materialize(rotate(grown, _orthonormal(g, m)), "block")
            total = len(grown.first()["q"])
            grown = materialize(rotate(grown, _orthonormal(_gram(grown, total))), "block")
            total = len(grown.first()["q"])
            if total == m:
                break
            basis, fresh, m = grown, total - m, total
        image = None
        for c in range(m):
            y = apply(basis.select("i", F.get("q", F.lit(c)).alias("x"))).select("i", F.col("x").alias(f"y{c}"))
            image = y if image is None else image.join(y, "i", "full")
        n_spmv += m
        both = materialize(basis.join(image, "i", "left").select("i", "q", F.array(*[F.coalesce(f"y{c}", F.lit(0.0)) for c in range(m)]).alias("a")), "block")
        row = both.agg(*[F.sum(F.get("q", F.lit(a)) * F.get("a", F.lit(b))) for a in range(m) for b in range(m)]).first()
        t = np.array(row, float).reshape(m, m)
        theta, s = np.linalg.eigh((t + t.T) / 2)
        take = np.argsort(-theta)[: min(k, m)]
        residual = _ritz_residuals(both, s[:, take], theta[take])
        if (residual <= tol * np.maximum(np.abs(theta[take]), 1e-12)).all() or restarts >= max_restarts or m >= n:
            return EigenResult(theta[take], materialize(rotate(basis, s[:, take]).withColumnRenamed("q", "u"), "vectors"), residual, n_spmv, restarts, time.time() - began, 0.0)
        q, restarts = rotate(basis, s[:, np.argsort(-theta)[: min(k + block, m)]]), restarts + 1


def _gram(basis: DataFrame, m: int) -> np.ndarray:
    row = basis.agg(*[F.sum(F.get("q", F.lit(a)) * F.get("q", F.lit(b))) for a in range(m) for b in range(a + 1)]).first()
    g = np.zeros((m, m))
    g[np.tril_indices(m)] = row
    return np.tril(g) + np.tril(g, -1).T


def _orthonormal(g: np.ndarray, fixed: int = 0) -> np.ndarray:
    """Matrix that turns vectors with Gram matrix g into orthonormal ones; the first ``fixed`` only lose rounding."""
    cols: list[np.ndarray] = []
    for c in range(len(g)):
        v = np.zeros(len(g))
        v[c] = 1
        for _ in range(2):
            for u in cols:
                v = v - (u @ g @ v) * u
        size = float(v @ g @ v)
        if size > 1e-12 * max(g[c, c], 1e-300) and size > 1e-24:
            cols.append(v / np.sqrt(size))
    return np.array(cols).T


def _ritz_residuals(both: DataFrame, s: np.ndarray, theta: np.ndarray) -> np.ndarray:
    m = s.shape[0]
    terms = []
    for c in range(s.shape[1]):
        r = sum((F.lit(float(s[k, c])) * (F.get("a", F.lit(k)) - F.lit(float(theta[c])) * F.get("q", F.lit(k))) for k in range(m)), F.lit(0.0))
        terms.append(F.sum(r * r))
    return np.sqrt(np.maximum(np.array(both.agg(*terms).first(), float), 0))


def lobpcg(apply: Product, vertices: DataFrame, k: int = 4, tol: float = 1e-3, most: int = 60, seed: int = 1) -> EigenResult:
    """Locally optimal block conjugate gradients for the k largest: Rayleigh-Ritz over current, residual and last step."""
    began, n_spmv = time.time(), 0
    x = vertices.select("i", F.array(*[start_vector(vertices, seed + 13 * b) for b in range(k)]).alias("q"))
    p: DataFrame | None = None
    history: list[float] = []
    for step in range(most):
        space = materialize(x if p is None else x.join(p.withColumnRenamed("q", "p"), "i").select("i", F.concat("q", "p").alias("q")), "lob")
        m = len(space.first()["q"])
        space = materialize(rotate(space, _orthonormal(_gram(space, m))), "lob")
        m = len(space.first()["q"])
        image = None
        for c in range(m):
            y = apply(space.select("i", F.get("q", F.lit(c)).alias("x"))).select("i", F.col("x").alias(f"y{c}"))
            image = y if image is None else image.join(y, "i", "full")
        n_spmv += m
        both = materialize(space.join(image, "i", "left").select("i", "q", F.array(*[F.coalesce(f"y{c}", F.lit(0.0)) for c in range(m)]).alias("a")), "lob")
        t = np.array(both.agg(*[F.sum(F.get("q", F.lit(a)) * F.get("a", F.lit(b))) for a in range(m) for b in range(m)]).first(), float).reshape(m, m)
        theta, s = np.linalg.eigh((t + t.T) / 2)
        take = np.argsort(-theta)[:k]
        residual = _ritz_residuals(both, s[:, take], theta[take])
        history.append(float(residual.max()))
        x = materialize(rotate(both, s[:, take]), "lob")
        if (residual <= tol * np.maximum(np.abs(theta[take]), 1e-12)).all() or step == most - 1:
            return EigenResult(theta[take], x.withColumnRenamed("q", "u"), residual, n_spmv, step, time.time() - began, 0.0, history)
        rest = [sum((F.lit(float(s[j, c])) * (F.get("a", F.lit(j)) - F.lit(float(theta[c])) * F.get("q", F.lit(j))) for j in range(m)), F.lit(0.0)) for c in take]
        r = both.select("i", F.array(*rest).alias("r"))
        if p is None:
            p = materialize(r.withColumnRenamed("r", "q"), "lob")
        else:
            # the last step: the new vectors without their part along the old ones, which come first in the space
            tail = s[:, take].copy()
            tail[:k] = 0
            last = rotate(both, tail).withColumnRenamed("q", "l")
            p = materialize(r.join(last, "i").select("i", F.concat("r", "l").alias("q")), "lob")
    raise AssertionError


def repeat_solve(apply: Product, vertices: DataFrame, repeats: int = 10, **options) -> tuple[float, list[EigenResult]]:
    """Mean seconds of solves from different starts, and their results."""
    runs = [krylov_schur(apply, vertices, seed=100 + r, **options) for r in range(repeats)]
    return sum(r.seconds for r in runs) / len(runs), runs


def forget(result: EigenResult) -> None:
    discard(result.vectors)
