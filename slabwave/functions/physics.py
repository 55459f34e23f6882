"""Finite differences of a nonlinear lossy wave equation, as numbers, columns and SQL text.

One order of operations is used everywhere, so columns, SQL text and numpy
agree to the last bit in double precision.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Medium:
    """Speed (m/s), density (kg/m3), diffusivity (m2/s) and coefficient of nonlinearity.

    Speed, density and nonlinearity are fixed values, as published.
    """

    c: float = 1500.0
    rho0: float = 1100.0
    delta: float = 4.5e-6
    beta: float = 6.0

    @classmethod
    def stable(cls) -> Medium:
        """The default of all workloads: a diffusivity a thousandth of the printed one."""
        return cls()

    @classmethod
    def printed(cls) -> Medium:
        """The printed diffusivity, with which the scheme grows without bound; for few steps only."""
        return cls(delta=4.5e-3)

    def linear(self) -> Medium:
        return replace(self, beta=0.0)

    def lossless(self) -> Medium:
        return replace(self, delta=0.0)


@dataclass(frozen=True)
class Lattice:
    """Spacing of points (m) and of time levels (s)."""

    dx: float = 1e-5
    dy: float = 1e-5
    dt: float = 1e-9


@dataclass(frozen=True)
class Coeffs:
    """Dimensionless factors of the update: space (kx, ky), damping, nonlinearity, and what divides the sum."""

    kx: float
    ky: float
    damp: float
    g: float
    lead: float


THIRD = {"printed": 1.0, "consistent": 0.5}


def coefficients(medium: Medium, lattice: Lattice = Lattice(), third_diff: str = "printed") -> Coeffs:
    """``third_diff``: the third time difference as printed (twice the derivative) or halved to be consistent."""
    damp = THIRD[third_diff] * medium.delta / (medium.c**2 * lattice.dt)
    lead = 1.0 - 3.0 * damp
    if lead == 0.0:
        raise ValueError("the update is singular: three times the damping factor is one")
    return Coeffs((medium.c * lattice.dt / lattice.dx) ** 2, (medium.c * lattice.dt / lattice.dy) ** 2, damp, 2.0 * medium.beta / (medium.rho0 * medium.c**2), lead)


def cfl(lattice: Lattice, c_max: float) -> float:
    """Points that a wave passes in a step; must be well under one."""
    return c_max * lattice.dt / min(lattice.dx, lattice.dy)


@dataclass(frozen=True)
class StabilityReport:
    damp: float
    growth: float
    ok: bool


def stability_report(medium: Medium, lattice: Lattice = Lattice(), third_diff: str = "printed") -> StabilityReport:
    """Growth a step of a field that is the same everywhere: the largest root beside the double root at one.

    The time differences alone leave (3d - 1) z^2 - 4d z + d, d the damping
    factor; the scheme can be stable only if its roots lie within the unit circle.
    """
    d = coefficients(medium, lattice, third_diff).damp
    growth = float(np.abs(np.roots([3 * d - 1, -4 * d, d])).max()) if d else 0.0
    return StabilityReport(d, growth, growth < 1.0)


#: Weights of the time differences, newest level first: (next, now, one back, two back, three back).
TIME_WEIGHTS = {
    "d2t_central": (1.0, -2.0, 1.0, 0.0, 0.0),
    "d3t": (3.0, -10.0, 12.0, -6.0, 1.0),
    "d1t_backward": (0.0, 11.0 / 6.0, -3.0, 1.5, -1.0 / 3.0),
    "d2t_backward": (0.0, 2.0, -5.0, 4.0, -1.0),
}
#: Weights of the space difference over two points on either side, to be divided by 12.
SPACE_WEIGHTS = (-1.0, 16.0, -30.0, 16.0, -1.0)


def weighted(values: list, weights: tuple[float, ...]):
    """Sum of value times weight from the left, terms of weight zero left out; values may be columns, arrays or numbers."""
    terms = [v * w for v, w in zip(values, weights, strict=True) if w]
    total = terms[0]
    for t in terms[1:]:
        total = total + t
    return total


def d2t_central(new, a, b):
    return weighted([new, a, b], TIME_WEIGHTS["d2t_central"][:3])


def d3t(new, a, b, d, e, third_diff: str = "printed"):
    return weighted([new, a, b, d, e], TIME_WEIGHTS["d3t"]) * THIRD[third_diff]


def d1t_backward(a, b, d, e):
    return weighted([a, b, d, e], TIME_WEIGHTS["d1t_backward"][1:])


def d2t_backward(a, b, d, e):
    return weighted([a, b, d, e], TIME_WEIGHTS["d2t_backward"][1:])


def nonlinear_term(a, b, d, e):
    """Half the second time difference of the square: squared rate plus value times curvature."""
    rate = d1t_backward(a, b, d, e)
    return rate * rate + a * d2t_backward(a, b, d, e)


def new_level(a, b, d, e, sx, sy, k: Coeffs):
    """The next level from four levels and the undivided second space differences of the newest."""
    lin = ((2.0 * a - b) + k.kx * sx) + k.ky * sy
    damped = lin + k.damp * (((12.0 * b - 10.0 * a) - 6.0 * d) + e)
    return (damped + k.g * nonlinear_term(a, b, d, e)) / k.lead


def space_difference(df: DataFrame, col: str, along: str, across: str) -> Column:
    """Five-point second difference of ``col`` along an axis, undivided by the spacing; zero outside the lattice."""
    w = Window.partitionBy(across).orderBy(along)
    zero = F.lit(0.0)
    far = F.coalesce(F.lead(col, 2).over(w), zero), F.coalesce(F.lag(col, 2).over(w), zero)
    near = F.coalesce(F.lead(col, 1).over(w), zero), F.coalesce(F.lag(col, 1).over(w), zero)
    return weighted([far[0], near[0], F.col(col), near[1], far[1]], SPACE_WEIGHTS) / 12.0


def d2x(df: DataFrame, col: str = "p0") -> DataFrame:
    return df.withColumn("sx", space_difference(df, col, "x", "y"))


def d2y(df: DataFrame, col: str = "p0") -> DataFrame:
    return df.withColumn("sy", space_difference(df, col, "y", "x"))


def laplacian(df: DataFrame, col: str = "p0", lattice: Lattice = Lattice()) -> DataFrame:
    """``df`` with sx, sy and lap, the sum of the two divided by the squared spacings."""
    out = d2y(d2x(df, col), col)
    return out.withColumn("lap", F.col("sx") / lattice.dx**2 + F.col("sy") / lattice.dy**2)


def step(history: DataFrame, k: Coeffs) -> DataFrame:
    """(y, x, p0..p3) one level on; two windows, so two exchanges."""
    s = d2y(d2x(history))
    a, b, d, e = (F.col(c) for c in ("p0", "p1", "p2", "p3"))
    new = new_level(a, b, d, e, F.col("sx"), F.col("sy"), k)
    return s.select("y", "x", new.alias("p0"), a.alias("p1"), b.alias("p2"), d.alias("p3"))


def step_varying(history: DataFrame, speed: DataFrame, medium: Medium, lattice: Lattice = Lattice(), third_diff: str = "printed") -> DataFrame:
    """As step(), with a speed of its own for each point from (y, x, c); points without one have the medium's."""
    s = d2y(d2x(history)).join(speed, ["y", "x"], "left").withColumn("c", F.coalesce("c", F.lit(medium.c)))
    c2 = F.col("c") * F.col("c")
    damp = F.lit(THIRD[third_diff] * medium.delta / lattice.dt) / c2
    kx, ky = c2 * ((lattice.dt / lattice.dx) ** 2), c2 * ((lattice.dt / lattice.dy) ** 2)
    g = F.lit(2.0 * medium.beta / medium.rho0) / c2
    a, b, d, e = (F.col(n) for n in ("p0", "p1", "p2", "p3"))
    lin = ((2.0 * a - b) + kx * F.col("sx")) + ky * F.col("sy")
    damped = lin + damp * (((12.0 * b - 10.0 * a) - 6.0 * d) + e)
    new = (damped + g * nonlinear_term(a, b, d, e)) / (F.lit(1.0) - 3.0 * damp)
    return s.select("y", "x", new.alias("p0"), a.alias("p1"), b.alias("p2"), d.alias("p3"))


def number(x: float, kind: str = "DOUBLE") -> str:
    """A literal that both SQL dialects read as this double, or as the nearest single."""
    text = repr(float(x))
    text = text if "e" in text else text + "e0"
    return text if kind == "DOUBLE" else f"CAST({text} AS {kind})"


def step_sql(source: str, k: Coeffs, kind: str = "DOUBLE", store: str = "{}") -> str:
    """SELECT of one step over relation ``source``; runs on Spark and DuckDB. ``store`` is what the new value passes through."""
    n = lambda x: number(x, kind)

    def along(w: str) -> str:
        z = n(0.0)
        return f"((((lead(p0, 2, {z}) OVER {w}) * {n(-1)} + (lead(p0, 1, {z}) OVER {w}) * {n(16)} + p0 * {n(-30)}) + (lag(p0, 1, {z}) OVER {w}) * {n(16)}) + (lag(p0, 2, {z}) OVER {w}) * {n(-1)}) / {n(12)}"

    rate = f"(((p0 * {n(11 / 6)} + p1 * {n(-3)}) + p2 * {n(1.5)}) + p3 * {n(-1 / 3)})"
    curv = f"(((p0 * {n(2)} + p1 * {n(-5)}) + p2 * {n(4)}) + p3 * {n(-1)})"
    lin = f"((({n(2)} * p0 - p1) + {n(k.kx)} * sx) + {n(k.ky)} * sy)"
    damped = f"({lin} + {n(k.damp)} * ((({n(12)} * p1 - {n(10)} * p0) - {n(6)} * p2) + p3))"
    new = f"({damped} + {n(k.g)} * ({rate} * {rate} + p0 * {curv})) / {n(k.lead)}"
    return f"""SELECT y, x, {store.format(new)} AS p0, p0 AS p1, p1 AS p2, p2 AS p3
        FROM (SELECT y, x, p0, p1, p2, p3, {along("wx")} AS sx, {along("wy")} AS sy FROM {source}
              WINDOW wx AS (PARTITION BY y ORDER BY x), wy AS (PARTITION BY x ORDER BY y)) AS s"""


def steps_sql(first: str, steps: int, k: Coeffs, kind: str = "DOUBLE", store: str = "{}") -> str:
    """Chained common table expressions: h0 is ``first``, the last SELECT gives level ``steps``."""
    parts = [f"h0 AS ({first})"] + [f"h{i + 1} AS ({step_sql(f'h{i}', k, kind, store)})" for i in range(steps)]
    return f"WITH {', '.join(parts)} SELECT y, x, p0, p1, p2, p3 FROM h{steps}"


def exact_power(x: float) -> int | None:
    """The exponent if ``x`` is a power of two."""
    m, e = math.frexp(x)
    return e - 1 if m == 0.5 else None
