"""How often does an unrelated piece cover a query? Segments are taken as falling into D equally likely clusters."""

from __future__ import annotations

from fractions import Fraction
from functools import lru_cache
from math import comb, exp, lgamma, log

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from .segment import spread


def occupancy_pmf(n: int, i: int, d: int) -> float:
    """Probability that one of d clusters gets i of n segments."""
    if i < 0 or i > n:
        return 0.0
    if d == 1:
        return float(i == n)
    return exp(lgamma(n + 1) - lgamma(i + 1) - lgamma(n - i + 1) - i * log(d) + (n - i) * log(1 - 1 / d))


def false_cover_exact(x: int, y: int, d: int) -> Fraction:
    """Exact probability that x random segments reach the counts of y random ones in all d clusters (small sizes).

    Conditions on the last cluster's two counts and goes on with one cluster less.
    """

    @lru_cache(None)
    def p(x: int, y: int, d: int) -> Fraction:
        if x < y:
            return Fraction(0)
        if d == 1:
            return Fraction(1)
        hit = lambda n, i: Fraction(comb(n, i) * (d - 1) ** (n - i), d**n)
        return sum((hit(x, i) * sum((hit(y, j) * p(x - i, y - j, d - 1) for j in range(min(i, y) + 1)), Fraction(0)) for i in range(x + 1)), Fraction(0))

    return p(x, y, d)


def _direct(a: np.ndarray, b: np.ndarray, shape: tuple[int, int]) -> np.ndarray:
    """Truncated product, exact in relative terms: rows of the second variable are few."""
    out = np.zeros(shape)
    for j in range(b.shape[1]):
        for i in range(min(a.shape[1], shape[1] - j)):
            u, v = a[:, i], b[:, j]
            if u.any() and v.any():
                out[:, i + j] += np.convolve(u, v)[: shape[0]]
    return out


def false_cover(x: int, y: int, d: int) -> float:
    """The same by generating functions: x!y!/d^(x+y) times a coefficient of (sum over j <= i of u^i v^j / i!j!)^d.

    The series is tilted to Poisson weights with means x/d and y/d, so all numbers stay near 1, and raised by squaring.
    """
    if x < y:
        return 0.0
    if d == 1 or y == 0:
        return 1.0
    a, b = x / d, y / d
    pois = lambda m, n: np.exp(np.arange(n) * log(m) - m - np.array([lgamma(i + 1) for i in range(n)]))
    shape = (x + 1, y + 1)
    cell = np.outer(pois(a, x + 1), pois(b, y + 1)) * (np.arange(x + 1)[:, None] >= np.arange(y + 1)[None, :])
    result, power, left = None, cell, d
    while left:
        if left & 1:
            result = power if result is None else _direct(result, power, shape)
        left >>= 1
        if left:
            power = _direct(power, power, shape)
    whole = exp(x * log(x) - x - lgamma(x + 1) + y * log(y) - y - lgamma(y + 1))
    return float(min(1.0, result[x, y] / whole))


def false_cover_all(x: int, y: int, d: int) -> np.ndarray:
    """false_cover of all smaller sizes too, (x + 1) x (y + 1): the coefficients of one series hold them all."""
    ahead = np.arange(x + 1)[:, None] >= np.arange(y + 1)[None, :]
    if d == 1 or x == 0 or y == 0:
        return ahead.astype(float)
    pois = lambda m, n: np.exp(np.arange(n) * log(m) - m - np.array([lgamma(i + 1) for i in range(n)]))
    result, power, left = None, np.outer(pois(x / d, x + 1), pois(y / d, y + 1)) * ahead, d
    while left:
        if left & 1:
            result = power if result is None else _direct(result, power, ahead.shape)
        left >>= 1
        if left:
            power = _direct(power, power, ahead.shape)
    return np.minimum(1.0, result / np.outer(pois(x, x + 1), pois(y, y + 1)))


def false_cover_indep(x: int, y: int, d: int) -> float:
    """Approximation: clusters taken as independent."""
    if x < y:
        return 0.0
    px = np.array([occupancy_pmf(x, i, d) for i in range(x + 1)])
    py = np.array([occupancy_pmf(y, j, d) for j in range(y + 1)])
    at_most = np.cumsum(py)
    return float((px * at_most[np.minimum(np.arange(x + 1), y)]).sum() ** d)


def false_cover_mc(spark: SparkSession, x: int, y: int, d: int, trials: int, seed: int = 0) -> DataFrame:
    """(trials, covers): Monte-Carlo over seeded partitions."""

    def run(it):
        for pdf in it:
            out = 0
            for i in pdf["id"]:
                rng = np.random.default_rng([seed, int(i)])
                p = rng.multinomial(x, np.full(d, 1 / d), 1000)
                out += int((p >= rng.multinomial(y, np.full(d, 1 / d), 1000)).all(1).sum())
            yield pd.DataFrame({"trials": [1000 * len(pdf)], "covers": [out]})

    parts = max(1, trials // 1000)
    return spark.range(parts, numPartitions=min(parts, 64)).mapInPandas(run, "trials long, covers long").agg(F.sum("trials").alias("trials"), F.sum("covers").alias("covers"))


def false_cover_mc_grid(spark: SparkSession, x: int, ys: list[int], ds: list[int], trials: int, seed: int = 0) -> DataFrame:
    """(d, x, y, trials, covers): false_cover_mc of all cells in one stage, a row a thousand trials; the same draws."""
    every = spark.createDataFrame([(d, x, y) for d in ds for y in ys], "d int, x int, y int").crossJoin(spark.range(max(1, trials // 1000)))

    def run(it):
        for pdf in it:
            out = []
            for d, x, y, i in zip(pdf.d, pdf.x, pdf.y, pdf.id):
                rng = np.random.default_rng([seed, int(i)])
                p = rng.multinomial(x, np.full(d, 1 / d), 1000)
                out.append(int((p >= rng.multinomial(y, np.full(d, 1 / d), 1000)).all(1).sum()))
            yield pdf.drop(columns="id").assign(trials=1000, covers=out)

    dealt = every.repartition(spark.sparkContext.defaultParallelism, F.xxhash64("d", "y", "id"))
    return dealt.mapInPandas(run, "d int, x int, y int, trials long, covers long").groupBy("d", "x", "y").agg(F.sum("trials").alias("trials"), F.sum("covers").alias("covers"))


def expected_false_hits(n_pieces: int, x: int, y: int, d: int) -> float:
    return n_pieces * false_cover(x, y, d)


def false_cover_grid(spark: SparkSession, ds: list[int], ys: list[int], x: int = 393) -> DataFrame:
    """(d, x, y, p): the error surface."""
    grid = spark.createDataFrame([(d, x, y) for d in ds for y in ys], "d int, x int, y int").repartition(min(16, max(1, len(ds) * len(ys))))

    def run(it):
        for pdf in it:
            yield pdf.assign(p=[false_cover(int(a), int(b), int(c)) for a, b, c in zip(pdf.x, pdf.y, pdf.d)])

    return grid.mapInPandas(run, "d int, x int, y int, p double")


def false_cover_of(sizes: DataFrame, ds: list[int], ys: list[int]) -> DataFrame:
    """(d, x, y, p, independent, pieces) for the sizes (x, pieces) of given pieces: one series a number of clusters holds all sizes."""
    every = sizes.crossJoin(F.broadcast(sizes.sparkSession.createDataFrame([(d,) for d in ds], "d int")))

    def run(pdf):
        d, xs = int(pdf.d.iloc[0]), pdf.x.astype(int).to_numpy()
        p = false_cover_all(int(xs.max()), max(ys), d)
        rows = [(d, int(x), y, float(p[x, y]), false_cover_indep(int(x), y, d), int(n)) for x, n in zip(xs, pdf.pieces) for y in ys]
        return pd.DataFrame(rows, columns=["d", "x", "y", "p", "independent", "pieces"])

    return every.repartition(2 * len(ds), "d").groupBy("d").applyInPandas(run, "d int, x int, y int, p double, independent double, pieces long")


def false_cover_mc_of(pieces: DataFrame, y: int, d: int, trials: int, seed: int = 0) -> DataFrame:
    """(trials, covers) over given pieces (piece_id, x): each draws for its own size, seeded by its id, and all together at least `trials`."""
    each = -(-trials // max(1, pieces.count()))

    def run(it):
        for pdf in it:
            out = 0
            for i, x in zip(pdf.piece_id, pdf.x):
                rng = np.random.default_rng([seed, int(i) & 0xFFFFFFFFFFFFFFFF])
                for at in range(0, each, 1000):
                    n = min(1000, each - at)
                    out += int((rng.multinomial(int(x), np.full(d, 1 / d), n) >= rng.multinomial(y, np.full(d, 1 / d), n)).all(1).sum())
            yield pd.DataFrame({"trials": [each * len(pdf)], "covers": [out]})

    return spread(pieces, "piece_id").mapInPandas(run, "trials long, covers long").agg(F.sum("trials").alias("trials"), F.sum("covers").alias("covers"))


def false_cover_exact_of(sizes: DataFrame) -> DataFrame:
    """sizes (x, y, d and more columns) with num and den of the exact probability, as text: they outgrow every integer type."""
    fields = ", ".join(f"`{c}` {k}" for c, k in [*sizes.dtypes, ("num", "string"), ("den", "string")])

    def run(it):
        for pdf in it:
            p = [false_cover_exact(int(x), int(y), int(d)) for x, y, d in zip(pdf.x, pdf.y, pdf.d)]
            yield pdf.assign(num=[str(v.numerator) for v in p], den=[str(v.denominator) for v in p])

    return sizes.mapInPandas(run, fields)
