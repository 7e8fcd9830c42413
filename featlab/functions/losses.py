"""Convex losses as pairs of a Column expression and a numpy kernel, with their proximal steps."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Loss:
    """``value(z, b)`` in numpy, ``column(z, b)`` in Spark; ``prox(q, b, rho)`` is argmin over z of loss + rho/2 (q - z)^2."""

    name: str
    value: Callable[[np.ndarray, np.ndarray], np.ndarray]
    column: Callable[[Column, Column], Column]
    prox: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]
    linear: bool = False


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1.0 + np.tanh(0.5 * x))


def _root(f: Callable, df: Callable | None, low: np.ndarray, high: np.ndarray, steps: int = 120) -> np.ndarray:
    """Roots of an increasing function in brackets: Newton steps guarded by bisection.

    Every third step bisects: Newton steps may run in a cycle that stays inside a bracket that no longer shrinks.
    """
    low, high = low.copy(), high.copy()
    x = 0.5 * (low + high)
    for i in range(steps):
        y = f(x)
        high, low = np.where(y > 0, x, high), np.where(y > 0, low, x)
        nxt = x - y / np.maximum(df(x), 1e-12) if df and i % 3 < 2 else 0.5 * (low + high)
        nxt = np.where((nxt > low) & (nxt < high), nxt, 0.5 * (low + high))
        small = 1e-13 * np.maximum(1.0, np.abs(x))
        done = np.all((np.abs(nxt - x) < small) | (high - low < small))
        x = nxt
        if done:
            break
    return x


def prox_squared(q, b, rho):
    return (2 * b + rho * q) / (2 + rho)


def prox_absolute(q, b, rho):
    return b + np.sign(q - b) * np.maximum(np.abs(q - b) - 1 / rho, 0)


def prox_hinge(q, b, rho):
    t = b * q
    return np.where(t >= 1, q, np.where(t <= 1 - 1 / rho, q + b / rho, b))


#: Entries that a proximal step works on at a time, so that its arrays stay in the processor's cache.
CHUNK = 16_384


#: Nodes a unit of the tabled logistic step: cubic pieces of this length miss it by less than 1e-13.
NODES = 1024
#: Penalty from which steps are read off a table; below it the table, whose length grows with 1/rho, grows too long.
TABLED = 0.05


@lru_cache(maxsize=8)
def _logistic_table(rho: float) -> tuple[float, float, np.ndarray]:
    """Where the table begins and ends, and the four coefficients of each piece of e(t) = sigmoid(-(t + e)) / rho.

    Beyond the ends e is 0 or 1/rho to the last digit.
    """
    low, high = -np.ceil(1 / rho) - 40.0, 40.0
    t = np.linspace(low, high, int((high - low) * NODES) + 1)
    e = prox_logistic(t, np.ones(1), rho) - t
    s = sigmoid(-(t + e))
    f = s * (1 - s)
    slope = -f / (rho + f) / NODES
    rise, a, b = np.diff(e), slope[:-1], slope[1:]
    return low, high, np.column_stack([e[:-1], a, 3 * rise - 2 * a - b, a + b - 2 * rise])


def _tabled_logistic(q: np.ndarray, b: np.ndarray, rho: float) -> np.ndarray:
    """The logistic step of a matrix under one penalty: b in {-1, 1} turns it into a function of b q alone."""
    low, high, table = _logistic_table(rho)
    b = np.broadcast_to(b, (len(q), b.shape[1]))
    out, rows = np.empty(q.shape), max(1, CHUNK // max(q.shape[1], 1))
    for lo in range(0, len(q), rows):
        x, y = q[lo : lo + rows], b[lo : lo + rows]
        at = np.fmin(np.fmax(x * y, low), high)  # not a number comes out as it came in, by x
        at -= low
        at *= NODES
        k = np.minimum(at.astype(np.intp), len(table) - 1)
        at -= k
        c = table.take(k, axis=0)
        e = c[..., 3] * at
        e += c[..., 2]
        e *= at
        e += c[..., 1]
        e *= at
        e += c[..., 0]
        e *= y
        np.add(x, e, out=out[lo : lo + rows])
    return out


def prox_logistic(q, b, rho, method: str = "newton"):
    """b in {-1, 1}: root of rho (z - q) = b sigmoid(-b z): Newton steps kept inside the bracket q +- 1/rho, and bisection for
    the entries (if any) that they don't settle.  The steps of a matrix with a penalty per column are read off a table of them.
    """
    if method == "newton" and np.ndim(q) == 2 and np.ndim(b) == 2 and np.ndim(rho) < 2 and np.min(rho, initial=np.inf) >= TABLED:
        each = np.broadcast_to(np.asarray(rho, "f8"), q.shape[1:])
        if len(set(each.tolist())) <= 1:
            return _tabled_logistic(q, b, float(each[0])) if q.size else q.copy()
        out = np.empty(q.shape)
        for r in set(each.tolist()):
            mine = each == r
            out[:, mine] = _tabled_logistic(q[:, mine], b if b.shape[1] == 1 else b[:, mine], r)
        return out
    if method != "newton":
        f = lambda z: rho * (z - q) - b * sigmoid(-b * z)
        return _root(f, None, q - 1 / rho, q + 1 / rho)
    q, b, rho = np.broadcast_arrays(np.asarray(q, "f8"), np.asarray(b, "f8"), np.asarray(rho, "f8"))
    out, flat = np.empty(q.size), [np.ascontiguousarray(x).ravel() for x in (q, b, rho)]
    for lo in range(0, q.size, CHUNK):
        x, y, r = (v[lo : lo + CHUNK] for v in flat)
        z, low, high = x.copy(), x - 1 / r, x + 1 / r
        for _ in range(12):
            s = 0.5 - 0.5 * np.tanh(0.5 * y * z)
            move = (r * (z - x) - y * s) / (r + s * (1 - s))
            z = np.minimum(np.maximum(z - move, low), high)
            if np.abs(move).max(initial=0.0) < 1e-12:
                break
        else:
            odd = np.abs(r * (z - x) - y * sigmoid(-y * z)) > 1e-11
            if odd.any():
                x, y, r = x[odd], y[odd], r[odd]
                z[odd] = _root(lambda v: r * (v - x) - y * sigmoid(-y * v), lambda v: r + sigmoid(v) * sigmoid(-v), x - 1 / r, x + 1 / r)  # noqa: B023
        out[lo : lo + CHUNK] = z
    return out.reshape(q.shape)


def prox_lp(q, b, rho, p: float):
    if p == 1:
        return prox_absolute(q, b, rho)
    sign, r = np.sign(q - b), np.abs(q - b)
    d = _root(lambda d: p * d ** (p - 1) + rho * (d - r), None, np.zeros_like(r), r)
    return b + sign * d


squared = Loss("squared", lambda z, b: (z - b) ** 2, lambda z, b: (z - b) * (z - b), prox_squared, True)
absolute = Loss("absolute", lambda z, b: np.abs(z - b), lambda z, b: F.abs(z - b), prox_absolute)
hinge = Loss("hinge", lambda z, b: np.maximum(0, 1 - b * z), lambda z, b: F.greatest(F.lit(0.0), 1 - b * z), prox_hinge)
logistic = Loss("logistic", lambda z, b: np.logaddexp(0, -b * z), lambda z, b: F.log1p(F.exp(-F.abs(b * z))) + F.greatest(F.lit(0.0), -b * z), prox_logistic)


def lp(p: float) -> Loss:
    """Power loss |z - b|^p for p >= 1."""
    if p < 1:
        raise ValueError("p must be at least 1")
    return Loss(f"lp{p:g}", lambda z, b: np.abs(z - b) ** p, lambda z, b: F.pow(F.abs(z - b), F.lit(p)), lambda q, b, rho: prox_lp(q, b, rho, p))


LOSSES = {x.name: x for x in (squared, absolute, hinge, logistic)}


def prox_column(name: str, q: Column, b: Column, rho: float) -> Column:
    """Closed proximal steps as Column expressions; the logistic one is six guarded Newton steps."""
    if name == "squared":
        return (2 * b + rho * q) / (2 + rho)
    if name == "absolute":
        return b + F.signum(q - b) * F.greatest(F.abs(q - b) - 1 / rho, F.lit(0.0))
    if name == "hinge":
        t = b * q
        return F.when(t >= 1, q).when(t <= 1 - 1 / rho, q + b / rho).otherwise(b)
    if name == "logistic":
        z = q
        for _ in range(6):
            s = 1 / (1 + F.exp(b * z))
            z = z - (rho * (z - q) - b * s) / (rho + s * (1 - s))
        return z
    raise ValueError(name)
