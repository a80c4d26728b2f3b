"""Preferences: which columns to minimise or maximise, and how rows compare under them.

Every dimension is turned into a numeric key for which smaller is better: the value itself
for MIN, its negation for MAX (exact, unlike "upper bound minus value"). NaN counts as worst.
Keys are added to a table as columns k0, k1, ... under reserved names, so payload columns of
any name ride along untouched.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

KEY = "_frontier_k"
#: The worst finite key: NaN and infinite values count as it, so that an infinite box bound always means "open".
WORST = 1.7976931348623157e308


@dataclass(frozen=True)
class Preference:
    """One dimension: a column (name or expression) and its direction."""

    expr: object
    goal: str = "min"

    def column(self) -> Column:
        return F.col(self.expr) if isinstance(self.expr, str) else self.expr


@dataclass(frozen=True)
class PreferenceSpec:
    dims: tuple[Preference, ...]
    diff: tuple[str, ...] = ()
    nulls: str = "exclude"
    names: tuple[str, ...] = field(default=())

    def __post_init__(self):
        if self.nulls not in ("exclude", "worst", "incomparable"):
            raise ValueError("nulls is one of exclude, worst, incomparable")
        if not self.dims:
            raise ValueError("at least one dimension is needed")

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def keys(self) -> list[str]:
        return [f"{KEY}{i}" for i in range(self.d)]

    def subset(self, which: Sequence[int]) -> PreferenceSpec:
        return replace(self, dims=tuple(self.dims[i] for i in which))


def prefer(min: Sequence = (), max: Sequence = (), diff: Sequence[str] = (), nulls: str = "exclude", order: Sequence | None = None) -> PreferenceSpec:  # noqa: A002
    """A spec from columns to minimise and columns to maximise; `order` may give the dimensions as (column, goal) pairs instead."""
    pairs = list(order) if order is not None else [(c, "min") for c in min] + [(c, "max") for c in max]
    return PreferenceSpec(tuple(Preference(c, g.lower()) for c, g in pairs), tuple(diff), nulls)


def numeric(df: DataFrame, column: Column) -> Column:
    """The column as a double that keeps its order: dates as days, timestamps as microseconds, intervals as their length."""
    kind = df.select(column.alias("x")).schema["x"].dataType
    if isinstance(kind, T.DateType):
        column = F.unix_date(column)
    elif isinstance(kind, T.TimestampType):
        column = F.unix_micros(column)
    elif isinstance(kind, T.TimestampNTZType):
        column = F.unix_micros(F.to_utc_timestamp(column.cast("timestamp"), "UTC"))
    elif isinstance(kind, T.DayTimeIntervalType):
        column = F.unix_micros(F.lit("1970-01-01 00:00:00").cast("timestamp") + column)
    elif isinstance(kind, T.YearMonthIntervalType):
        column = F.months_between(F.lit("2000-01-01").cast("date") + column, F.lit("2000-01-01").cast("date"))
    elif isinstance(kind, T.BooleanType):
        column = column.cast("int")
    elif isinstance(kind, T.StringType):
        raise TypeError("give a string dimension an order with ordinal()")
    return column.cast("double")


def with_keys(df: DataFrame, spec: PreferenceSpec) -> DataFrame:
    """`df` with one key column per dimension: smaller is better, NaN is the worst, null as `spec.nulls` says."""
    out = {}
    for name, p in zip(spec.keys, spec.dims):
        value = numeric(df, p.column())
        value = F.when(F.isnan(value), F.lit(WORST)).otherwise(-value if p.goal == "max" else value) + F.lit(0.0)
        # null passes through least() and greatest() only if it is the sole argument, so it is kept apart
        value = F.when(value.isNotNull(), F.least(F.greatest(value, F.lit(-WORST)), F.lit(WORST)))
        out[name] = F.coalesce(value, F.lit(WORST)) if spec.nulls == "worst" else value
    keyed = df.withColumns(out)
    if spec.nulls == "exclude":
        keyed = keyed.where(" and ".join(f"{k} is not null" for k in spec.keys))
    return keyed


def key_rows(df: DataFrame, spec: PreferenceSpec) -> DataFrame:
    """Only the key columns, without rows that cannot be compared: all that the methods read of the data."""
    keys = with_keys(df, spec).select(*spec.keys, *spec.diff)
    return keys.where(" and ".join(f"{k} is not null" for k in spec.keys)) if spec.nulls == "incomparable" else keys


def fetch(df: DataFrame, spec: PreferenceSpec, found: DataFrame) -> DataFrame:
    """Rows of `df` whose keys are in `found`: copies stay, payload is read only now."""
    keyed = with_keys(df, spec)
    on = [*spec.keys, *spec.diff]
    rows = keyed.join(found.select(*on), on, "left_semi") if not spec.diff else keyed.alias("a").join(
        found.select(*on).alias("b"), F.expr(" and ".join([*(f"a.{k} = b.{k}" for k in spec.keys), *(f"a.`{c}` <=> b.`{c}`" for c in spec.diff)])), "left_semi")
    if spec.nulls == "incomparable":
        rows = rows.unionByName(keyed.where(" or ".join(f"{k} is null" for k in spec.keys)))
    return rows.select(*df.columns)


def bounds(df: DataFrame, spec: PreferenceSpec) -> tuple[list[float], list[float]]:
    """Best and worst key of each dimension; one aggregate over the key columns."""
    return size_and_bounds(df, spec)[1:]


def size_and_bounds(df: DataFrame, spec: PreferenceSpec) -> tuple[int, list[float], list[float]]:
    """Number of comparable rows, best and worst key of each dimension, in one aggregate."""
    row = key_rows(df, spec).agg(F.count(F.lit(1)).alias("n"), *(F.min(k).alias(f"lo{i}") for i, k in enumerate(spec.keys)), *(F.max(k).alias(f"hi{i}") for i, k in enumerate(spec.keys))).first()
    lo, hi = [row[f"lo{i}"] for i in range(spec.d)], [row[f"hi{i}"] for i in range(spec.d)]
    return row.n, [0.0 if x is None else x for x in lo], [0.0 if x is None else x for x in hi]


def dominates(a: str, b: str, spec: PreferenceSpec) -> Column:
    """Whether the row of alias `a` is at least as good as that of `b` everywhere and better somewhere."""
    all_good = " and ".join(f"{a}.{k} <= {b}.{k}" for k in spec.keys)
    some_better = " or ".join(f"{a}.{k} < {b}.{k}" for k in spec.keys)
    return F.expr(f"({all_good}) and ({some_better})")


def dominates_array(a, b, goals: Sequence[str]) -> Column:
    """Dominance of array columns, with built-in array functions only."""
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    # element by element, as generated code; only arrays longer than the goals take the general form
    le, lt = F.lit(True), F.lit(False)
    for i, g in enumerate(goals):
        x, y = (F.get(v, F.lit(i)).cast("double") * F.lit(-1.0 if g == "max" else 1.0) for v in (a, b))
        le, lt = le & (x <= y), lt | (x < y)
    longer = F.get(a, F.lit(len(goals))).isNotNull() | F.get(b, F.lit(len(goals))).isNotNull()
    signs = F.array(*(F.lit(-1.0 if g == "max" else 1.0) for g in goals))
    keyed = lambda x: F.zip_with(x.cast("array<double>"), signs, lambda v, s: v * s)
    pairs = F.arrays_zip(keyed(a).alias("x"), keyed(b).alias("y"))
    return F.when(longer, F.forall(pairs, lambda p: p["x"] <= p["y"]) & F.exists(pairs, lambda p: p["x"] < p["y"])).otherwise(le & lt)


# --- monotone distances ---------------------------------------------------------------


def scale(a: float, b: float) -> tuple[float, float]:
    """Offset and span that bring keys between a and b to 0..1; infinite or equal bounds leave the span at 1."""
    a = a if abs(a) != float("inf") else 0.0
    return a, (b - a if b > a and b - a != float("inf") else 1.0)


def literal(v: float) -> str:
    """A double as SQL text."""
    return f"{v!r}D" if abs(v) != float("inf") else f"double('{'-' if v < 0 else ''}Infinity')"


class Distance:
    """A monotone distance from the best corner, over keys scaled to 0..1 of their bounds."""

    def scaled(self, keys: Sequence, lo: Sequence[float], hi: Sequence[float]) -> list:
        return [(k - scale(a, b)[0]) / scale(a, b)[1] for k, a, b in zip(keys, lo, hi)]

    def column(self, spec: PreferenceSpec, lo, hi) -> Column:
        return self.of(self.scaled([F.col(k) for k in spec.keys], lo, hi), native=True)

    def rows(self, keys, lo, hi):
        """The same over the rows of a NumPy matrix."""
        return self.of(self.scaled(list(keys.T), lo, hi), native=False)

    def of(self, x: list, native: bool):
        raise NotImplementedError


class Sum(Distance):
    def of(self, x, native):
        return _add(x)


@dataclass(frozen=True)
class WeightedSum(Distance):
    """Weighted sum of unscaled distances from the best corner; weights of 0 or more."""

    weights: tuple[float, ...]

    def __post_init__(self):
        if any(w < 0 for w in self.weights):
            raise ValueError("weights must not be negative")

    def scaled(self, keys, lo, hi):
        return [k - scale(a, 0.0)[0] for k, a in zip(keys, lo)]

    def of(self, x, native):
        return _add([v * float(w) for v, w in zip(x, self.weights)])


class Euclid(Distance):
    """Squares by multiplication (monotone in floating point); the root is left out, as it changes no order."""

    def of(self, x, native):
        return _add([v * v for v in x])


@dataclass(frozen=True)
class Lp(Distance):
    p: int = 3

    def of(self, x, native):
        parts = []
        for v in x:
            y = v
            for _ in range(self.p - 1):
                y = y * v
            parts.append(y)
        return _add(parts)


class MaxNorm(Distance):
    def of(self, x, native):
        if native:
            return F.greatest(*x) if len(x) > 1 else x[0]
        import numpy as np

        return np.maximum.reduce(x)


@dataclass(frozen=True)
class OneDim(Distance):
    index: int = 0

    def of(self, x, native):
        return x[self.index]


@dataclass(frozen=True)
class Custom(Distance):
    """A user's function of the scaled keys; must be monotone in each (see check_monotone)."""

    function: object

    def of(self, x, native):
        return self.function(x)


def distance_name(f: Distance) -> list | None:
    """A distance as its kind and parameters, for distance_from(); None for a user's function."""
    if isinstance(f, Custom):
        return None
    return [type(f).__name__, *(list(v) if isinstance(v, tuple) else v for v in vars(f).values())]


def distance_from(name: list | None) -> Distance:
    if name is None:
        raise ValueError("a Custom distance is not saved: give it again")
    kind = {k.__name__: k for k in (Sum, WeightedSum, Euclid, Lp, MaxNorm, OneDim)}[name[0]]
    return kind(*(tuple(v) if isinstance(v, list) else v for v in name[1:]))


def _add(parts: list):
    out = parts[0]
    for p in parts[1:]:
        out = out + p
    return out


def order_key(f: Distance, spec: PreferenceSpec, lo, hi) -> Column:
    """(distance, keys): under it a row always comes after the rows that dominate it, even where distances tie or round alike."""
    return F.struct(f.column(spec, lo, hi).alias("f"), *spec.keys)


def weights_from_click(point: Sequence[float], origin: Sequence[float] | None = None, spans: Sequence[float] | None = None, floor: float = 1e-3) -> WeightedSum:
    """Weights inverse to the clicked distances from the best corner, the largest distance weighing 1; zero distances count as a small share of the range."""
    origin = origin or [0.0] * len(point)
    spans = spans or [max(abs(p - o) for p, o in zip(point, origin)) or 1.0] * len(point)
    away = [max(abs(p - o), floor * s) for p, o, s in zip(point, origin, spans)]
    return WeightedSum(tuple(max(away) / a for a in away))


def click_weights(df: DataFrame, spec: PreferenceSpec, floor: float = 1e-3) -> DataFrame:
    """`df` with the weights w0, w1, ... that a click on each of its rows gives: weights_from_click() as columns, from the best corner over the spans."""
    lo, hi = bounds(df, spec)
    away = [F.greatest(F.abs(F.col(k) - F.lit(a)), F.lit(floor * (b - a if b > a else 1.0))) for k, a, b in zip(spec.keys, lo, hi)]
    most = F.greatest(*away) if spec.d > 1 else away[0]
    return with_keys(df, spec).select(*df.columns, *(most / x for x in away)).toDF(*df.columns, *(f"w{i}" for i in range(spec.d)))


def check_monotone(f: Distance, df: DataFrame, spec: PreferenceSpec, rows: int = 300, seed: int = 1) -> bool:
    """Whether no pair of a bounded sample of rows has a dominator farther away than what it dominates."""
    from frontier.functions.kernels import to_matrix

    lo, hi = bounds(df, spec)
    sample = to_matrix(key_rows(df, spec).orderBy(F.rand(seed)).limit(rows), spec.d)
    if not len(sample):
        return True
    far = f.rows(sample, lo, hi)
    below = (sample[:, None, :] <= sample[None, :, :]).all(axis=2)
    return not (below & (far[:, None] > far[None, :])).any()
