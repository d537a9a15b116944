"""Similarity measures made of three functions: what becomes of a value, a number for each item, and a value for each pair.

`preprocess` gets the value and the item's statistics (n_users, total, square, mean, spread), `norm` is an aggregate over
preprocessed values, `similarity` gets the dot product, the binary dot product, both norms and the number of users. All are
functions from Column to Column, so they stay in generated code. A pair outside a measure's domain gets null.

`bound` gives, from what is known before the dot product (users and largest preprocessed value of each item, norms, number of
users), the best value the pair can reach; it serves early pruning."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Pair:
    """What a similarity may use; each a Column. m: number of users."""

    dot: Column
    cooc: Column
    n_i: Column
    n_j: Column
    m: Column


@dataclass(frozen=True)
class Reach:
    """What a bound may use: users, largest absolute preprocessed value and norm of each item, number of users."""

    f_i: Column
    f_j: Column
    max_i: Column
    max_j: Column
    n_i: Column
    n_j: Column
    m: Column

    @property
    def most(self) -> Column:
        return F.least(self.f_i, self.f_j)

    @property
    def least(self) -> Column:
        return F.greatest(F.lit(1.0), self.f_i + self.f_j - self.m)


def _one(v: Column, stats: dict[str, Column]) -> Column:
    return F.lit(1.0)


def _same(v: Column, stats: dict[str, Column]) -> Column:
    return v


def _unit(v: Column, stats: dict[str, Column]) -> Column:
    return v / F.nullif(F.sqrt(stats["square"]), F.lit(0.0))


def _centred(v: Column, stats: dict[str, Column]) -> Column:
    return F.when(stats["spread"] > 0, (v - stats["mean"]) / F.sqrt(stats["spread"]))


def _no_norm(p: Column) -> Column:
    return F.lit(0.0)


def _square(p: Column) -> Column:
    return F.sum(p * p)


def _count(p: Column) -> Column:
    return F.count(F.lit(1)).cast("double")


@dataclass(frozen=True)
class Measure:
    """symmetric False: the value of (i, j) differs from that of (j, i), and both are given. binary: the dot product is the
    co-occurrence count."""

    name: str
    preprocess: Callable[[Column, dict[str, Column]], Column]
    norm: Callable[[Column], Column]
    similarity: Callable[[Pair], Column]
    bound: Callable[[Reach], Column] | None = None
    symmetric: bool = True
    higher_is_closer: bool = True
    binary: bool = True

    def reversed(self, p: Pair) -> Column:
        """The value of (j, i)."""
        return self.similarity(Pair(p.dot, p.cooc, p.n_j, p.n_i, p.m))


def _x_log_x(x: Column) -> Column:
    return F.when(x > 0, x * F.ln(x)).otherwise(0.0)


def _llr(p: Pair) -> Column:
    """Twice the difference of entropies of the 2x2 table and of its margins, with H(k..) the sum of k ln(k / sum)."""
    both, only_j, only_i = p.cooc, p.n_j - p.cooc, p.n_i - p.cooc
    neither = p.m - p.n_i - p.n_j + p.cooc
    table = _x_log_x(both) + _x_log_x(only_j) + _x_log_x(only_i) + _x_log_x(neither) - _x_log_x(p.m)
    rows = _x_log_x(p.n_j) + _x_log_x(p.m - p.n_j) - _x_log_x(p.m)
    columns = _x_log_x(p.n_i) + _x_log_x(p.m - p.n_i) - _x_log_x(p.m)
    return F.greatest(2 * (table - rows - columns), F.lit(0.0))


def _share(p: Pair) -> Column:
    return p.m * p.cooc / (p.n_i * p.n_j * p.n_j)


def _logit(x: Column) -> Column:
    return F.when((x > 0) & (x < 1), F.ln(x / (1 - x)))


def _pmi(p: Pair) -> Column:
    return p.cooc / p.m * F.ln(p.cooc / (p.n_i * p.n_j))


def _pmi_standard(p: Pair) -> Column:
    return p.cooc / p.m * F.ln(p.m * p.cooc / (p.n_i * p.n_j))


def _salton(p: Pair) -> Column:
    return _share(p) * -F.ln(p.n_j / p.m)


def _at(r: Reach, c: Column) -> Pair:
    return Pair(c, c, r.f_i, r.f_j, r.m)


def _ends(f: Callable[[Pair], Column]) -> Callable[[Reach], Column]:
    """The larger end of the feasible counts: right for functions that are convex in the count."""
    return lambda r: F.greatest(f(_at(r, r.least)), f(_at(r, r.most)))


def _product(r: Reach) -> Column:
    """No dot product exceeds the number of shared users times the largest values, nor 1 for vectors of length 1."""
    return F.least(F.lit(1.0), r.most * r.max_i * r.max_j)


MEASURES: dict[str, Measure] = {}


def register_measure(measure: Measure) -> Measure:
    """Makes a measure of one's own known by its name."""
    if measure.name in MEASURES:
        raise ValueError(f"there is a measure {measure.name}")
    MEASURES[measure.name] = measure
    return measure


def measure_named(measure: str | Measure) -> Measure:
    if isinstance(measure, Measure):
        return measure
    if measure not in MEASURES:
        raise ValueError(f"no measure {measure}; known: {sorted(MEASURES)}")
    return MEASURES[measure]


for _m in (
    Measure("cosine", _unit, _no_norm, lambda p: p.dot, _product, binary=False),
    Measure("pearson", _centred, _no_norm, lambda p: p.dot, _product, binary=False),
    Measure("euclidean", _same, _square, lambda p: F.sqrt(F.greatest(p.n_i + p.n_j - 2 * p.dot, F.lit(0.0))), lambda r: F.abs(F.sqrt(r.n_i) - F.sqrt(r.n_j)), higher_is_closer=False, binary=False),
    Measure("common_neighbors", _one, _no_norm, lambda p: p.cooc, lambda r: r.most),
    Measure("jaccard", _one, _count, lambda p: p.cooc / (p.n_i + p.n_j - p.cooc), lambda r: r.most / F.greatest(r.f_i, r.f_j)),
    Measure("manhattan", _one, _count, lambda p: p.n_i + p.n_j - 2 * p.cooc, lambda r: F.abs(r.f_i - r.f_j), higher_is_closer=False),
    Measure("pmi", _one, _count, _pmi, _ends(_pmi)),
    Measure("pmi_standard", _one, _count, _pmi_standard, _ends(_pmi_standard)),
    Measure("salton_idf", _one, _count, _salton, lambda r: F.greatest(_salton(_at(r, r.most)), _salton(Pair(r.most, r.most, r.f_j, r.f_i, r.m))), symmetric=False),
    Measure("log_odds", _one, _count, lambda p: _logit(_share(p)), None, symmetric=False),
    Measure("log_likelihood", _one, _count, _llr, _ends(_llr)),
    Measure("cosine_binary", _one, _count, lambda p: p.cooc / F.sqrt(p.n_i * p.n_j), lambda r: r.most / F.sqrt(r.f_i * r.f_j)),
    Measure("overlap", _one, _count, lambda p: p.cooc / F.least(p.n_i, p.n_j), lambda r: F.lit(1.0)),
    Measure("euclidean_similarity", _same, _square, lambda p: 1 / (1 + F.sqrt(F.greatest(p.n_i + p.n_j - 2 * p.dot, F.lit(0.0)))), lambda r: 1 / (1 + F.abs(F.sqrt(r.n_i) - F.sqrt(r.n_j))), binary=False),
    Measure("manhattan_similarity", _one, _count, lambda p: 1 / (1 + p.n_i + p.n_j - 2 * p.cooc), lambda r: 1 / (1 + F.abs(r.f_i - r.f_j))),
):
    register_measure(_m)
