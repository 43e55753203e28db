"""Spin algebra: projectors (1 - gamma), (1 + gamma) split into a projection to half spinors and a rebuild.

A gamma of direction k is off-diagonal, [[0, B], [B*, 0]] with B = i sigma_k in space and 1 in time.  So the
lower two rows of 1 -+ gamma are -+B* times the upper two: the upper rows project, and -+B* rebuilds.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The Pauli matrices.
PAULI = np.array([[[0, 1], [1, 0]], [[0, -1j], [1j, 0]], [[1, 0], [0, -1]]])
OFF = [1j * PAULI[0], 1j * PAULI[1], 1j * PAULI[2], np.eye(2)]
GAMMA5 = (-1, -1, 1, 1)


def gamma(mu: int) -> np.ndarray:
    out = np.zeros((4, 4), complex)
    out[:2, 2:], out[2:, :2] = OFF[mu], OFF[mu].conj().T
    return out


def project_matrix(mu: int, sign: int) -> np.ndarray:
    """2x4.  sign +1: neighbour ahead, 1 - gamma; sign -1: neighbour behind, 1 + gamma."""
    return np.concatenate([np.eye(2), -sign * OFF[mu]], axis=1)


def rebuild_matrix(mu: int, sign: int) -> np.ndarray:
    """4x2."""
    return np.concatenate([np.eye(2), -sign * OFF[mu].conj().T])


def _rows(matrix):
    for mu in range(4):
        for sign in (1, -1):
            m = matrix(mu, sign)
            for a, b in np.argwhere(m != 0):
                yield mu, sign, int(a), int(b), int(m[a, b].real), int(m[a, b].imag)


def project_table(spark: SparkSession) -> DataFrame:
    """mu, sign, h, spin, cre, cim: 32 rows, whatever the lattice."""
    return spark.createDataFrame(list(_rows(project_matrix)), "mu int, sign int, h int, spin int, cre int, cim int")


def rebuild_table(spark: SparkSession) -> DataFrame:
    """mu, sign, spin, h, cre, cim: 32 rows."""
    return spark.createDataFrame(list(_rows(rebuild_matrix)), "mu int, sign int, spin int, h int, cre int, cim int")


def full_table(spark: SparkSession) -> DataFrame:
    """mu, sign, spin_out, spin, cre, cim of the whole projector, for the path without the split."""
    whole = lambda mu, sign: np.eye(4) - sign * gamma(mu)
    return spark.createDataFrame(list(_rows(whole)), "mu int, sign int, spin_out int, spin int, cre int, cim int")


def _linear(terms: list[tuple[complex, Column, Column]]) -> tuple[Column, Column]:
    re = im = None
    for c, a, b in terms:
        x, y = (a, b) if c == 1 else (-a, -b) if c == -1 else (-b, a) if c == 1j else (b, -a)
        re, im = (x, y) if re is None else (re + x, im + y)
    return re, im


def _apply(matrix: np.ndarray, v: Column, rows: int, spins: int) -> Column:
    out = []
    for a in range(rows):
        for colour in range(3):
            terms = [(complex(matrix[a, s]), v[2 * (3 * s + colour)], v[2 * (3 * s + colour) + 1]) for s in range(spins) if matrix[a, s] != 0]
            out += _linear(terms)
    return F.array(*out)


def project(psi: Column, mu: int, sign: int) -> Column:
    """24 numbers to the 12 of a half spinor; additions only."""
    return _apply(project_matrix(mu, sign), psi, 2, 4)


def rebuild(chi: Column, mu: int, sign: int) -> Column:
    """12 numbers back to 24; signs and swaps only."""
    return _apply(rebuild_matrix(mu, sign), chi, 4, 2)


def link_mul(u: Column, chi: Column, adjoint: bool = False) -> Column:
    """Link matrix (18 numbers), or its adjoint, times a half spinor."""
    out = []
    for h in range(2):
        for r in range(3):
            re, im = [], []
            for c in range(3):
                k = 2 * (3 * c + r if adjoint else 3 * r + c)
                ur, ui = u[k], -u[k + 1] if adjoint else u[k + 1]
                xr, xi = chi[2 * (3 * h + c)], chi[2 * (3 * h + c) + 1]
                re.append(ur * xr - ui * xi)
                im.append(ur * xi + ui * xr)
            out += [re[0] + re[1] + re[2], im[0] + im[1] + im[2]]
    return F.array(*out)


def gamma5(df: DataFrame) -> DataFrame:
    """gamma5 times a field of (site, psi): the upper two spins change sign."""
    return df.withColumn("psi", F.transform("psi", lambda v, k: F.when(k < 12, -v).otherwise(v)))


def direction(psi: np.ndarray, u: np.ndarray, mu: int, sign: int) -> np.ndarray:
    """Projector and link of one direction for (n, 4, 3) neighbours and (n, 3, 3) links; sign -1 takes the adjoint link."""
    half = np.matmul(project_matrix(mu, sign), psi)
    half = np.matmul(half, u.transpose(0, 2, 1) if sign > 0 else u.conj())
    return np.matmul(rebuild_matrix(mu, sign), half)


def _single(matrix: np.ndarray) -> tuple[list[int], np.ndarray]:
    """(column, value) of the one entry in each row of a 2x2 matrix."""
    at = [int(np.flatnonzero(r)[0]) for r in matrix]
    return at, np.array([r[k] for r, k in zip(matrix, at, strict=True)])[:, None, None]


_UP = {(mu, s): _single(-s * OFF[mu]) for mu in range(4) for s in (1, -1)}
_DOWN = {(mu, s): _single(-s * OFF[mu].conj().T) for mu in range(4) for s in (1, -1)}


def add_direction(out: np.ndarray, psi: np.ndarray, u: np.ndarray, mu: int, sign: int) -> None:
    """Adds projector and link of one direction to out (4, 3, n), for psi (4, 3, n) and u (3, 3, n); sign -1 takes the adjoint link.

    Sites lie along the last axis, so every step is one long vector operation; all but the link product are additions and phases.
    """
    at, phase = _UP[mu, sign]
    half = psi[:2] + phase * psi[2:][at]
    if sign < 0:
        u = u.conj().swapaxes(0, 1)
    turned = u[None, :, 0] * half[:, None, 0]
    turned += u[None, :, 1] * half[:, None, 1]
    turned += u[None, :, 2] * half[:, None, 2]
    out[:2] += turned
    at, phase = _DOWN[mu, sign]
    out[2:] += phase * turned[at]


def as_complex(values: np.ndarray, *shape: int) -> np.ndarray:
    return np.ascontiguousarray(values, np.float64).view(np.complex128).reshape(-1, *shape)


def as_numbers(values: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(values.reshape(len(values), int(np.prod(values.shape[1:])))).view(np.float64) + 0.0


def expand_rows(u: np.ndarray) -> np.ndarray:
    """(n, 2, 3) to (n, 3, 3): the third row is the conjugate cross product of the first two."""
    return np.concatenate([u, np.cross(u[:, 0], u[:, 1]).conj()[:, None]], axis=1)
