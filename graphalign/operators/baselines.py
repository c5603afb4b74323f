"""What the method is compared with."""

from __future__ import annotations

from itertools import product

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import matching


def embedding_only(cand: DataFrame, one_to_one: bool = False) -> DataFrame:
    """u, v: each vertex's most similar candidate, or the half-approximate matching of the similarities."""
    if one_to_one:
        return matching.dominant(cand).select("u", "v")
    top = cand.groupBy("u").agg(F.max(F.struct("w", (-F.col("v")).alias("m"))).alias("t"))
    return top.select("u", (-F.col("t.m")).alias("v"))


def weight_only(cand: DataFrame) -> DataFrame:
    return matching.dominant(cand)


class Local:
    """The same method on arrays in one process: the comparison solver and the twin that results are tested against."""

    def __init__(self, cand: list[tuple[int, int, int, float]], pairs: list[tuple[int, int]], alpha: float = 1.0, beta: float = 2.0):
        cand = sorted(cand)
        self.eid, self.u, self.v = ([c[k] for c in cand] for k in range(3))
        self.w = np.array([c[3] for c in cand], float)
        at = {e: i for i, e in enumerate(self.eid)}
        self.e, self.f = np.array([at[e] for e, _ in pairs], int), np.array([at[f] for _, f in pairs], int)
        self.alpha, self.beta, n = alpha, beta, len(cand)
        self.y, self.z, self.s_ef, self.s_fe = np.zeros(n), np.zeros(n), np.zeros(len(pairs)), np.zeros(len(pairs))

    def _others(self, x: np.ndarray, key: list[int], floor_zero: bool) -> np.ndarray:
        groups: dict[int, list[float]] = {}
        for k, val in zip(key, x.tolist(), strict=True):
            groups.setdefault(k, []).append(val)
        out = np.empty(len(x))
        for i, k in enumerate(key):
            g = sorted(groups[k], reverse=True)
            out[i] = g[0] if x[i] != g[0] else (g[1] if len(g) > 1 else 0.0)
        return np.maximum(out, 0) if floor_zero else out

    def step(self, g: float, floor_zero: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        f_ef, f_fe = np.clip(self.beta + self.s_fe, 0, self.beta), np.clip(self.beta + self.s_ef, 0, self.beta)
        d = self.alpha * self.w
        np.add.at(d, self.e, f_ef)
        np.add.at(d, self.f, f_fe)
        y, z = d - self._others(self.z, self.v, floor_zero), d - self._others(self.y, self.u, floor_zero)
        t = y + z - d
        self.s_ef, self.s_fe = g * (t[self.e] - f_ef) + (1 - g) * self.s_ef, g * (t[self.f] - f_fe) + (1 - g) * self.s_fe
        self.y, self.z = g * y + (1 - g) * self.y, g * z + (1 - g) * self.z
        return d, y, z

    def objective(self, chosen: list[int]) -> float:
        on = np.zeros(len(self.w), bool)
        on[chosen] = True
        return float(self.alpha * self.w[on].sum() + self.beta * (on[self.e] & on[self.f]).sum())

    def align(self, gamma: float = 0.9, iterations: int = 20, floor_zero: bool = True) -> tuple[float, list[int]]:
        best, m = 0.0, []
        for p in range(1, iterations + 1):
            _, y, z = self.step(gamma**p, floor_zero)
            for x in (y, z):
                got = matching.greedy(self.eid, self.u, self.v, x.tolist())
                if (o := self.objective(got)) > best:
                    best, m = o, got
        return best, [self.eid[i] for i in m]

    def brute_force(self) -> tuple[float, list[int]]:
        """The optimum over all subsets, for a few candidates."""
        if len(self.w) > 16:
            raise ValueError("too many candidates for all subsets")
        best, m = 0.0, []
        for on in product((0, 1), repeat=len(self.w)):
            c = [i for i, x in enumerate(on) if x]
            if len({self.u[i] for i in c}) == len(c) == len({self.v[i] for i in c}) and (o := self.objective(c)) > best:
                best, m = o, c
        return best, [self.eid[i] for i in m]
