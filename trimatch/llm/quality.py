"""Quality classifier: random Fourier features of document statistics, ridge by summed normal equations, isotonic calibration.

1. Every text becomes a vector of STATISTICS, written once to the shared folder.
2. Ridge regression on random Fourier features (an approximate Gaussian kernel): each partition sums its share of the normal
   equations, the sums are added up row by row over the cluster in two levels, and the driver solves a system of fixed size.
3. A fold that the fit didn't see is scored, counted by score bins, and pooled to a non-decreasing step function, which
   maps raw scores to probabilities.

Labels, language, source and id are never inputs of a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trimatch.llm.batches import slices
from trimatch.llm.rows import with_key
from trimatch.plans.storage import Workspace

STATISTICS = (
    "log_chars", "log_words", "letters", "upper", "digits", "white", "newlines", "commas_stops", "symbols", "bars", "non_ascii", "word_length",
    "word_length_spread", "distinct_words", "repeated_next", "top_word", "upper_words", "symbol_ends", "distinct_lines", "line_words", "stops_per_word",
)
FEATURES = 256
RIDGE = 1e-3
BINS = 2048
LOWEST, HIGHEST = -0.5, 1.5
SEED = 11
#: Partitions whose sums are added up first, so that no task reads a row of every partition: 1 MB of them.
SPAN = 512

_BYTES = np.zeros((256, 8), dtype=np.int64)
for _k, _set in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t\n\r\x0b\x0c", b"\n", b".,;:?", b"!#$%&*<>{}[]=+~^_@\\/", b"|")):
    _BYTES[list(_set), _k] = 1


def statistics(text: str) -> list[float]:
    """STATISTICS of one text; zeros for an empty one."""
    raw = text.encode()
    if not raw:
        return [0.0] * len(STATISTICS)
    counts = np.bincount(np.frombuffer(raw, dtype=np.uint8), minlength=256)
    lower, upper, digits, white, newlines, stops, symbols, bars = (counts @ _BYTES).tolist()
    n, foreign = len(raw), int(counts[128:].sum())
    letters = lower + upper + foreign
    words = raw.split()
    m = max(1, len(words))
    lengths = np.fromiter(map(len, words), dtype=np.float64, count=len(words)) if words else np.zeros(1)
    freq: dict[bytes, int] = {}
    for w in words:
        freq[w] = freq.get(w, 0) + 1
    lines = [x for x in raw.split(b"\n") if x.strip()]
    return [
        np.log1p(len(text)), np.log1p(len(words)), letters / n, upper / max(1, lower + upper), digits / n, white / n, newlines / n, stops / n, symbols / n, bars / n, foreign / n,
        min(50.0, float(lengths.mean())), min(50.0, float(lengths.std())), len(freq) / m, sum(map(eq, words, words[1:])) / m, max(freq.values(), default=0) / m,
        sum(map(bytes.isupper, words)) / m, sum(w[-1] in b"!#$%&*|" for w in words) / m, len(set(lines)) / max(1, len(lines)), np.log1p(m / max(1, len(lines))), stops / m,
    ]


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches):
        x = np.array([statistics(t or "") for t in b.column(2).to_pylist()], dtype=np.float64).reshape(-1, len(STATISTICS))
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), _lists(x)], ["id", "th", "x"])


def _lists(x: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, x.shape[1], dtype=np.int32)), pa.array(x.ravel()))


def _matrix(column: pa.Array) -> np.ndarray:
    return np.asarray(column.flatten()).reshape(len(column), -1) if len(column) else np.zeros((0, len(STATISTICS)))


@dataclass(frozen=True)
class Model:
    """What a score needs: standardisation, the random features, ridge weights, and the calibration's steps."""

    mean: np.ndarray
    spread: np.ndarray
    frequencies: np.ndarray
    phases: np.ndarray
    weights: np.ndarray
    steps: tuple[np.ndarray, np.ndarray]

    def lift(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.spread, -4, 4)
        return np.hstack([np.sqrt(2 / len(self.phases)) * np.cos(z @ self.frequencies + self.phases), np.ones((len(x), 1))])

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.lift(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(self.raw(x), *self.steps), 0, 1)


def _normal_equations(model: Model, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = 0.0
    for b in batches:
        z = model.lift(_matrix(b.column(0)))
        y = np.asarray(b.column(1), dtype=np.float64)
        total = total + z.T @ np.hstack([z, y[:, None]])
    if np.ndim(total):
        span = np.full(len(total), TaskContext.get().partitionId() // SPAN, dtype=np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total), dtype=np.int32)), pa.array(span), _lists(total)], ["i", "span", "v"])


def _add_up(table: pa.Table) -> pa.Table:
    v = sum(_matrix(c) .sum(0) for c in table.column("v").chunks if len(c))
    return pa.table({"i": table.column("i")[:1].cast(pa.int32()), "v": _lists(np.asarray(v)[None, :])})


def _binned(model: Model, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        at = (np.clip(model.raw(_matrix(b.column(0))), LOWEST, HIGHEST) - LOWEST) / (HIGHEST - LOWEST) * (BINS - 1)
        yield pa.RecordBatch.from_arrays([pa.array(np.rint(at).astype(np.int32)), b.column(1)], ["bin", "y"])


def pooled(weight: np.ndarray, mean: np.ndarray) -> np.ndarray:
    """Non-decreasing values that fit the means best (pool adjacent violators)."""
    blocks: list[list[float]] = []
    for w, m in zip(weight, mean, strict=True):
        blocks.append([w, m, 1])
        while len(blocks) > 1 and blocks[-2][1] >= blocks[-1][1]:
            w2, m2, n2 = blocks.pop()
            w1, m1, n1 = blocks.pop()
            blocks.append([w1 + w2, (w1 * m1 + w2 * m2) / (w1 + w2), n1 + n2])
    return np.concatenate([np.full(int(n), m) for _, m, n in blocks]) if blocks else np.zeros(0)


def fold(id_col: str) -> Column:
    """crc32 of the id as text, modulo 5; fold 0 is held out. A null id counts as fold 1."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5, F.lit(1))


def measured(docs: DataFrame, ws: Workspace, *, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, th, x) for every row, written once; th: the text's hash, which tells rows of one id apart."""
    rows = with_key(docs, id_col=id_col, text=text).select("_id", "_th", F.col(text).cast("string"))
    return ws.save(rows.mapInArrow(_measure, "id long, th long, x array<double>"), "statistics")


def fit(vectors: DataFrame, labels: DataFrame, ws: Workspace, *, id_col: str = "doc_id", label: str = "quality") -> Model:
    """Fit on the labelled rows of folds 2 to 4 and calibrate on fold 1. Rows with a null label don't count. With no labelled
    row the score is 0.5 throughout; with labels of one kind only it is that label."""
    known = labels.select(F.col(id_col).cast("long").alias("id"), F.col(label).cast("double").alias("y")).filter("y is not null and id is not null")
    known = known.withColumn("fold", fold("id")).filter("fold <> 0")
    rows = ws.save(vectors.join(known, "id").select("x", "y", "fold"), "labelled")
    d = len(STATISTICS)
    moments = rows.agg(F.count("*").alias("n"), F.avg("y").alias("y"), *[f(F.col("x")[i]).alias(f"{k}{i}") for i in range(d) for k, f in (("m", F.avg), ("s", F.stddev_pop))]).first()
    rng = np.random.default_rng(SEED)
    blank = Model(
        np.array([moments[f"m{i}"] or 0.0 for i in range(d)]), np.array([max(moments[f"s{i}"] or 0.0, 1e-6) for i in range(d)]),
        rng.normal(size=(d, FEATURES)) / np.sqrt(d), rng.uniform(0, 2 * np.pi, FEATURES), np.zeros(FEATURES + 1), (np.array([0.0]), np.array([0.5 if moments["y"] is None else moments["y"]])),
    )
    if not moments["n"] or moments["y"] in (0.0, 1.0):
        return blank
    sums = rows.filter("fold <> 1").select("x", "y").mapInArrow(partial(_normal_equations, blank), "i int, span int, v array<double>")
    sums = sums.groupBy("i", "span").applyInArrow(_add_up, "i int, v array<double>")
    sums = sorted(sums.groupBy("i").applyInArrow(_add_up, "i int, v array<double>").collect())
    if not sums:
        return blank
    a = np.array([r["v"] for r in sums])
    weights = np.linalg.solve(a[:, :-1] + RIDGE * max(1.0, a[-1, -2]) * np.eye(len(a)) / 100, a[:, -1])
    fitted = Model(blank.mean, blank.spread, blank.frequencies, blank.phases, weights, blank.steps)
    bins = rows.filter("fold = 1").select("x", "y").mapInArrow(partial(_binned, fitted), "bin int, y double")
    bins = sorted(tuple(r) for r in bins.groupBy("bin").agg(F.count("*"), F.avg("y")).collect())
    if not bins:
        return Model(fitted.mean, fitted.spread, fitted.frequencies, fitted.phases, weights, (np.array([0.0, 1.0]), np.array([0.0, 1.0])))
    at = LOWEST + np.array([b[0] for b in bins]) * (HIGHEST - LOWEST) / (BINS - 1)
    return Model(fitted.mean, fitted.spread, fitted.frequencies, fitted.phases, weights, (at, pooled(np.array([b[1] for b in bins], float), np.array([b[2] for b in bins]))))


def _score(model: Model, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(model.score(_matrix(b.column(2))))], ["id", "th", "score"])


def _scored(docs: DataFrame, labels: DataFrame, ws: Workspace, id_col: str, text: str, label: str, threshold: float) -> DataFrame:
    """(id, th, score, predicted) for every row."""
    vectors = measured(docs, ws, id_col=id_col, text=text)
    scored = vectors.mapInArrow(partial(_score, fit(vectors, labels, ws, id_col=id_col, label=label)), "id long, th long, score double")
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def score(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text: str = "text", label: str = "quality", threshold: float = 0.3) -> DataFrame:
    """One row per input row: id_col, held_out (fold 0), score (0 to 1), predicted (1 if score >= threshold).

    A null text counts as empty and is scored like any other. Repeated ids each get their score. Empty table: empty result."""
    scored = _scored(docs, labels, Workspace(docs.sparkSession, "quality"), id_col, text, label, threshold)
    return scored.select(F.col("id").alias(id_col), (fold("id") == 0).alias("held_out"), "score", "predicted")


def _kept(model: Model, at: int, threshold: float, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows whose text (column `at`) is predicted 1."""
    for b in slices(batches):
        x = np.array([statistics(t or "") for t in b.column(at).cast(pa.string()).to_pylist()], dtype=np.float64).reshape(-1, len(STATISTICS))
        yield b.filter(pa.array(model.score(x) >= threshold))


def drop_poor(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text: str = "text", label: str = "quality", threshold: float = 0.3) -> DataFrame:
    """The rows of docs that are predicted 1, all columns. The fit reads the statistics of every row; then each row is scored where it lies
    and goes on or not, so that no document is exchanged."""
    ws = Workspace(docs.sparkSession, "quality")
    model = fit(measured(docs, ws, id_col=id_col, text=text), labels, ws, id_col=id_col, label=label)
    ws.free_all_but()
    return docs.mapInArrow(partial(_kept, model, docs.columns.index(text), threshold), docs.schema)


def op6_quality_classifier(spark, sf_dir: str) -> DataFrame:
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
