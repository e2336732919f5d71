"""Distance functions. Each Metric has a Column form (native, inside the plan) and a numpy form (for kernels).

column(a, b): a, b are lists of payload columns of the two objects. numpy(one, many): one is the payload of an object as a list,
many the payloads of others as a list of arrays; returns a float array."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class NotAMetric(ValueError):
    """Raised for a function that breaks an axiom the bounds rest on."""


@dataclass(frozen=True)
class Metric:
    name: str
    column: Callable[[list[Column], list[Column]], Column]
    numpy: Callable[[list, list], np.ndarray]
    #: Whole-number distances: ties and equality are exact, no rounding slack is needed.
    exact: bool = False
    #: One call costs far more than a few subtractions: its results are written rather than computed twice.
    costly: bool = False
    #: Jaccard's distance of one array without repeats: what sets share can be counted for many at once.
    sets: bool = False
    #: The plain edit distance of one string: many can be computed together.
    edits: bool = False


def _vec(many) -> np.ndarray:
    return np.stack([np.asarray(x, dtype=float) for x in many]) if len(many) else np.zeros((0, 1))


def absolute() -> Metric:
    """|a - b| on one number."""
    return Metric("absolute", lambda a, b: F.abs(a[0] - b[0]), lambda x, ys: np.abs(np.asarray(ys[0], float) - float(x[0])), True)


def manhattan(weights: tuple[float, ...] = ()) -> Metric:
    """Weighted sum of absolute differences over the payload columns."""
    w = lambda n: weights or (1,) * n
    return Metric(
        "manhattan",
        lambda a, b: reduce(lambda s, t: s + t, [F.abs(x - y).cast("bigint") * F.lit(k) for x, y, k in zip(a, b, w(len(a)), strict=True)]),
        lambda x, ys: sum(k * np.abs(np.asarray(y, float) - float(v)) for v, y, k in zip(x, ys, w(len(x)), strict=True)),
        True,
    )


def chebyshev() -> Metric:
    """The greatest absolute difference over the payload columns."""
    return Metric(
        "chebyshev",
        lambda a, b: F.greatest(*[F.abs(x - y) for x, y in zip(a, b, strict=True)], *([F.lit(0)] if len(a) == 1 else [])),
        lambda x, ys: np.max([np.abs(np.asarray(y, float) - float(v)) for v, y in zip(x, ys, strict=True)], axis=0),
        True,
    )


def _total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def euclidean() -> Metric:
    """Straight-line distance of two arrays."""
    return Metric(
        "euclidean",
        lambda a, b: F.sqrt(_total(F.zip_with(a[0], b[0], lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))))),
        lambda x, ys: np.sqrt(((_vec(ys[0]) - np.asarray(x[0], float)) ** 2).sum(1)),
    )


def minkowski(p: float) -> Metric:
    """Minkowski distance of two arrays, p >= 1."""
    if p < 1:
        raise NotAMetric("Minkowski distances need p >= 1")
    return Metric(
        f"minkowski {p}",
        lambda a, b: F.pow(_total(F.zip_with(a[0], b[0], lambda x, y: F.pow(F.abs(x.cast("double") - y.cast("double")), F.lit(float(p))))), F.lit(1.0 / p)),
        lambda x, ys: (np.abs(_vec(ys[0]) - np.asarray(x[0], float)) ** p).sum(1) ** (1 / p),
    )


def arc() -> Metric:
    """The angle between unit vectors."""
    dot = lambda a, b: _total(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")))
    return Metric(
        "arc",
        lambda a, b: F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), dot(a[0], b[0])))),
        lambda x, ys: np.arccos(np.clip(_vec(ys[0]) @ np.asarray(x[0], float), -1, 1)),
    )


def edit_distance(a: str, b: str) -> int:
    """Insertions, deletions and replacements of code points."""
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def edit_distances(a: str, bs: list[str]) -> np.ndarray:
    """edit_distance of one string to many, a row of the table for all of them at a time: a cell is the least of the row above's
    proposals and of those to its left, whose unit steps a running minimum over (proposal - place) takes at once."""
    width = max(map(len, bs), default=0)
    codes = np.full((len(bs), width), -1, dtype=np.int32)
    for k, b in enumerate(bs):
        codes[k, : len(b)] = np.frombuffer(b.encode("utf-32-le", "surrogatepass"), dtype=np.int32)
    place = np.arange(width + 1, dtype=np.int32)
    row = np.broadcast_to(place, (len(bs), width + 1))
    for i, x in enumerate(a, 1):
        made = np.empty((len(bs), width + 1), dtype=np.int32)
        made[:, 0] = i
        made[:, 1:] = np.minimum(row[:, 1:] + 1, row[:, :-1] + (codes != ord(x)))
        row = np.minimum.accumulate(made - place, axis=1) + place
    return row[np.arange(len(bs)), [len(b) for b in bs]].astype(float)


def levenshtein(cap: int | None = None) -> Metric:
    """Edit distance in code points; beyond a cap, cap + 1 (still a metric: the lesser of a metric and a constant)."""
    native = lambda a, b: F.levenshtein(a[0], b[0]).cast("bigint")
    if cap is not None:
        native = lambda a, b: F.when(F.levenshtein(a[0], b[0], cap) < 0, F.lit(cap + 1)).otherwise(F.levenshtein(a[0], b[0], cap)).cast("bigint")
    limit = np.inf if cap is None else cap + 1
    return Metric("levenshtein", native, lambda x, ys: np.minimum(edit_distances(x[0], list(ys[0])), limit), True, True, edits=cap is None)


def hamming() -> Metric:
    """Differing bits of two longs."""
    return Metric(
        "hamming", lambda a, b: F.bit_count(a[0].bitwiseXOR(b[0])).cast("bigint"),
        lambda x, ys: np.bitwise_count(np.asarray(ys[0], np.int64).view(np.uint64) ^ np.array(int(x[0]), np.int64).view(np.uint64)).astype(float), True,
    )


def jaccard(distinct: bool = False) -> Metric:
    """1 - shared / all of two arrays taken as sets; 0 for two empty ones. distinct: no array repeats an element, so that the union
    need not be built."""

    def native(a, b):
        shared = F.size(F.array_intersect(a[0], b[0]))
        union = F.size(a[0]) + F.size(b[0]) - shared if distinct else F.size(F.array_union(a[0], b[0]))
        return F.when(union == 0, F.lit(0.0)).otherwise(1.0 - shared / union)

    def numeric(x, ys):
        one = set(x[0])
        return np.array([1 - len(one & set(y)) / len(one | set(y)) if one or len(y) else 0.0 for y in ys[0]])

    return Metric("jaccard", native, numeric, costly=True, sets=distinct)


def discrete() -> Metric:
    return Metric("discrete", lambda a, b: (a[0] != b[0]).cast("bigint"), lambda x, ys: np.array([float(y != x[0]) for y in ys[0]]), True)


def tree() -> Metric:
    """Two levels: 0 for the same leaf, 1 for the same parent, else 2. Payload: leaf, parent."""
    return Metric(
        "tree", lambda a, b: F.when(a[0] == b[0], 0).when(a[1] == b[1], 1).otherwise(2).cast("bigint"),
        lambda x, ys: np.where(np.asarray(ys[0]) == x[0], 0.0, np.where(np.asarray(ys[1]) == x[1], 1.0, 2.0)), True,
    )


def map_manhattan() -> Metric:
    """Sum of absolute differences of two maps of numbers, missing keys counting as 0."""

    def native(a, b):
        gap = F.map_zip_with(a[0], b[0], lambda _, x, y: F.abs(F.coalesce(x, F.lit(0)) - F.coalesce(y, F.lit(0))))
        return F.aggregate(F.map_values(gap), F.lit(0).cast("bigint"), lambda s, x: s + x)

    def numeric(x, ys):
        one = dict(x[0])
        out = []
        for y in ys[0]:
            y = dict(y)
            out.append(sum(abs(one.get(k, 0) - y.get(k, 0)) for k in {*one, *y}))
        return np.array(out, float)

    return Metric("map manhattan", native, numeric, True)


def add(*ms: Metric) -> Metric:
    """The sum of metrics over the same payload."""
    return Metric("+".join(m.name for m in ms), lambda a, b: reduce(lambda s, t: s + t, [m.column(a, b) for m in ms]), lambda x, ys: sum(m.numpy(x, ys) for m in ms), all(m.exact for m in ms))


def maximum(*ms: Metric) -> Metric:
    return Metric("max", lambda a, b: F.greatest(*[m.column(a, b) for m in ms]), lambda x, ys: np.max([m.numpy(x, ys) for m in ms], axis=0), all(m.exact for m in ms))


def scale(m: Metric, by: float) -> Metric:
    if by <= 0:
        raise NotAMetric("a metric stays one only under a positive scale")
    return Metric(f"{by} {m.name}", lambda a, b: m.column(a, b) * F.lit(by), lambda x, ys: m.numpy(x, ys) * by, m.exact and float(by).is_integer())


def cap(m: Metric, at: float) -> Metric:
    return Metric(f"{m.name} up to {at}", lambda a, b: F.least(m.column(a, b), F.lit(at)), lambda x, ys: np.minimum(m.numpy(x, ys), at), m.exact)


def on(m: Metric, *columns: int) -> Metric:
    """A metric on some of the payload columns."""
    return Metric(m.name, lambda a, b: m.column([a[i] for i in columns], [b[i] for i in columns]), lambda x, ys: m.numpy([x[i] for i in columns], [ys[i] for i in columns]), m.exact)


def from_score(score: Metric, c: float) -> Metric:
    """A similarity score as the distance c - s, and 0 for equal payloads. c must make it a metric: see fitted_constant."""
    return Metric(
        f"{c} - {score.name}",
        lambda a, b: F.when(reduce(lambda s, t: s & t, [x == y for x, y in zip(a, b, strict=True)]), F.lit(0.0)).otherwise(F.lit(float(c)) - score.column(a, b)),
        lambda x, ys: np.where([all(v == y[i] for v, y in zip(x, ys, strict=True)) for i in range(len(ys[0]))], 0.0, c - score.numpy(x, ys)),
    )


def user(fn: Callable[[list, list], np.ndarray], name: str = "user", exact: bool = False) -> Metric:
    """A metric given as a numpy function only. Its Column form is an Arrow-batched UDF over one struct of both payloads, which calls
    fn once for each left object of a batch."""

    def native(a, b):
        n = len(a)

        def run(rows: pd.DataFrame) -> pd.Series:
            columns = [rows.iloc[:, k].tolist() for k in range(2 * n)]
            lots: dict[str, list[int]] = {}
            for i, one in enumerate(zip(*columns[:n], strict=True)):
                lots.setdefault(repr(one), []).append(i)
            out = np.empty(len(rows))
            for at in lots.values():
                out[at] = fn([c[at[0]] for c in columns[:n]], [[c[i] for i in at] for c in columns[n:]])
            return pd.Series(out)

        run.__annotations__ = {"rows": pd.DataFrame, "return": pd.Series}
        return F.pandas_udf(run, "double")(F.struct(*[x.alias(f"a{k}") for k, x in enumerate(a)], *[x.alias(f"b{k}") for k, x in enumerate(b)]))

    return Metric(name, native, fn, exact, True)


def table(distances: DataFrame) -> Callable[[DataFrame, str, str], DataFrame]:
    """A metric given as rows (i, j, d): joins d to a frame of pairs in either orientation."""
    both = distances.select(F.least("i", "j").alias("_p"), F.greatest("i", "j").alias("_q"), F.col("d").alias("dist")).dropDuplicates(["_p", "_q"])

    def add_distance(pairs: DataFrame, i: str, j: str) -> DataFrame:
        keyed = pairs.withColumns({"_p": F.least(i, j), "_q": F.greatest(i, j)})
        return keyed.join(both, ["_p", "_q"], "left").withColumn("dist", F.when(F.col(i) == F.col(j), 0.0).otherwise(F.col("dist"))).drop("_p", "_q")

    return add_distance


def cosine_gap(unsafe: bool = False) -> Metric:
    """1 - cosine: no metric; its bounds would be unsound."""
    if not unsafe:
        raise NotAMetric("1 - cosine breaks the triangle inequality: use arc()")
    a = arc()
    return Metric("1 - cosine", lambda x, y: 1 - F.cos(a.column(x, y)), lambda x, ys: 1 - np.cos(a.numpy(x, ys)))


def squared_euclidean(unsafe: bool = False) -> Metric:
    if not unsafe:
        raise NotAMetric("squared Euclidean distance breaks the triangle inequality: use euclidean()")
    e = euclidean()
    return Metric("squared euclidean", lambda x, y: F.pow(e.column(x, y), 2), lambda x, ys: e.numpy(x, ys) ** 2)


#: Exchange scores of letters for alignment: equal, vowel for vowel or consonant for consonant, other; and a gap. Fixed values.
MATCH, ALIKE, UNLIKE, GAP = 4, 1, -1, -2
VOWELS = "aeiouy"


def alignment_score(a: str, b: str) -> int:
    """Best global alignment with the scores above."""
    row = [GAP * j for j in range(len(b) + 1)]
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], GAP * i
        for j, y in enumerate(b, 1):
            s = MATCH if x == y else ALIKE if (x in VOWELS) == (y in VOWELS) else UNLIKE
            last, row[j] = row[j], max(row[j] + GAP, row[j - 1] + GAP, last + s)
    return row[-1]


def alignment() -> Metric:
    """The alignment score (a similarity, to be wrapped by from_score)."""
    return user(lambda x, ys: np.array([alignment_score(x[0], y) for y in ys[0]], float), "alignment", True)


REGISTRY: dict[str, Callable[..., Metric]] = {
    "absolute": absolute, "manhattan": manhattan, "chebyshev": chebyshev, "euclidean": euclidean, "minkowski": minkowski, "arc": arc, "levenshtein": levenshtein,
    "hamming": hamming, "jaccard": jaccard, "discrete": discrete, "tree": tree, "map_manhattan": map_manhattan,
}


def metric(name: str, *args, **kwargs) -> Metric:
    return REGISTRY[name](*args, **kwargs)
