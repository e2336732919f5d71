"""HTML extraction by a recurrent block labeller: a numpy bidirectional LSTM reads a page's blocks in order, as tag-path and
hashed-word vectors, and labels each as article or not with the whole page as context.

The network is trained on the driver from pages made by rule (html_training), with a fixed seed: a few thousand weights, the
same for every input, that travel with the tasks. Each task reads pages in groups of like length."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache, partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.llm.html_blocks import WIDTH, Block, blocks, vectors
from trimatch.llm.html_training import MARK, Pages

HIDDEN, INNER = 20, 32
PAGES, EPOCHS, BATCH = 1600, 7, 32
#: Pages read together by a task.
GROUP = 128

Weights = dict[str, np.ndarray]


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def initial(seed: int = 5) -> Weights:
    rng = np.random.default_rng(seed)
    w = {"in": rng.normal(0, 0.15, (WIDTH, INNER)), "in_b": np.zeros(INNER), "out": rng.normal(0, 0.2, 2 * HIDDEN + INNER), "out_b": np.zeros(1)}
    for d in ("f", "b"):
        w[f"{d}_x"] = rng.normal(0, 0.2, (INNER, 4 * HIDDEN))
        w[f"{d}_h"] = rng.normal(0, 0.2, (HIDDEN, 4 * HIDDEN))
        w[f"{d}_b"] = np.r_[np.zeros(HIDDEN), np.ones(HIDDEN), np.zeros(2 * HIDDEN)]  # gates: in, forget, out, cell
    return {k: v.astype(np.float32) for k, v in w.items()}


def _run(w: Weights, d: str, x: np.ndarray, mask: np.ndarray, keep: bool) -> tuple[np.ndarray, list]:
    """One direction over x (pages, blocks, INNER); masked places leave the state as it is. keep: hold each step's gates and states
    for back-propagation."""
    n, t, _ = x.shape
    h, c = np.zeros((n, HIDDEN), np.float32), np.zeros((n, HIDDEN), np.float32)
    out, kept = np.zeros((n, t, HIDDEN), np.float32), []
    fed = x @ w[f"{d}_x"] + w[f"{d}_b"]
    for k in range(t) if d == "f" else range(t - 1, -1, -1):
        z = fed[:, k] + h @ w[f"{d}_h"]
        g = _sigmoid(z[:, : 3 * HIDDEN])
        i, f, o, a = g[:, :HIDDEN], g[:, HIDDEN : 2 * HIDDEN], g[:, 2 * HIDDEN :], np.tanh(z[:, 3 * HIDDEN :])
        m = mask[:, k, None]
        c2 = np.where(m, f * c + i * a, c)
        tc = np.tanh(c2)
        h2 = np.where(m, o * tc, h)
        if keep:
            kept.append((k, h, c, i, f, o, a, tc, m))
        h, c = h2, c2
        out[:, k] = h
    return out, kept


def _back(w: Weights, d: str, x: np.ndarray, kept: list, dout: np.ndarray, grads: Weights) -> np.ndarray:
    dx = np.zeros_like(x)
    dh, dc = np.zeros_like(dout[:, 0]), np.zeros_like(dout[:, 0])
    for k, h, c, i, f, o, a, tc, m in reversed(kept):
        dh = dh + dout[:, k]
        own = np.where(m, dh, 0)
        dc2 = np.where(m, dc + own * o * (1 - tc * tc), 0)
        dz = np.hstack([dc2 * a * i * (1 - i), dc2 * c * f * (1 - f), own * tc * o * (1 - o), dc2 * i * (1 - a * a)])
        grads[f"{d}_x"] += x[:, k].T @ dz
        grads[f"{d}_h"] += h.T @ dz
        grads[f"{d}_b"] += dz.sum(0)
        dx[:, k] += dz @ w[f"{d}_x"].T
        dh = np.where(m, dz @ w[f"{d}_h"].T, dh)
        dc = np.where(m, dc2 * f, dc)
    return dx


def forward(w: Weights, x: np.ndarray, mask: np.ndarray, keep: bool = False) -> tuple[np.ndarray, tuple]:
    """Probabilities (pages, blocks) that a block is of the article."""
    e = np.tanh(x @ w["in"] + w["in_b"])
    f, kf = _run(w, "f", e, mask, keep)
    b, kb = _run(w, "b", e, mask, keep)
    both = np.concatenate([f, b, e], axis=2)
    return _sigmoid(both @ w["out"] + w["out_b"]), (e, kf, kb, both)


def gradients(w: Weights, x: np.ndarray, mask: np.ndarray, y: np.ndarray) -> tuple[float, Weights]:
    """Mean cross-entropy over the unmasked blocks, and its gradients by back-propagation through both directions."""
    p, (e, kf, kb, both) = forward(w, x, mask, True)
    n = max(1, mask.sum())
    loss = float(-(np.where(y, np.log(p + 1e-9), np.log(1 - p + 1e-9)) * mask).sum() / n)
    dz = ((p - y) * mask / n).astype(np.float32)
    grads = {k: np.zeros_like(v) for k, v in w.items()}
    grads["out"] = np.einsum("nt,ntk->k", dz, both)
    grads["out_b"] = dz.sum(keepdims=True).reshape(1)
    dboth = dz[:, :, None] * w["out"]
    de = dboth[:, :, 2 * HIDDEN :].copy()
    de += _back(w, "f", e, kf, dboth[:, :, :HIDDEN], grads)
    de += _back(w, "b", e, kb, dboth[:, :, HIDDEN : 2 * HIDDEN], grads)
    da = de * (1 - e * e)
    grads["in"] = np.einsum("ntw,nti->wi", x, da, optimize=True)
    grads["in_b"] = da.sum((0, 1))
    return loss, grads


def padded(sequences: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    t = max(1, max(map(len, sequences), default=1))
    x = np.zeros((len(sequences), t, WIDTH), np.float32)
    mask = np.zeros((len(sequences), t), bool)
    for i, s in enumerate(sequences):
        x[i, : len(s)] = s
        mask[i, : len(s)] = True
    return x, mask


def labelled(page: str) -> tuple[list[Block], np.ndarray]:
    found = blocks(page)
    y = np.array([MARK in b.text for b in found], bool)
    for b in found:
        b.text = b.text.replace(MARK, "")
    return [b for b in found if b.text], y[[bool(b.text) for b in found]] if found else y


@lru_cache(maxsize=1)
def trained(seed: int = 5, pages: int = PAGES, epochs: int = EPOCHS) -> Weights:
    """Weights after Adam over the made pages."""
    made = Pages(seed)
    data = [(vectors(b), y) for b, y in (labelled(made.page()) for _ in range(pages)) if b]
    data.sort(key=lambda d: len(d[1]))
    groups = [data[i : i + BATCH] for i in range(0, len(data), BATCH)]
    rng = np.random.default_rng(seed)
    w = initial(seed)
    m, v = ({k: np.zeros_like(x) for k, x in w.items()} for _ in range(2))
    step = 0
    for epoch in range(epochs):
        for g in rng.permutation(len(groups)):
            x, mask = padded([d[0] for d in groups[g]])
            y = np.zeros(mask.shape, bool)
            for i, d in enumerate(groups[g]):
                y[i, : len(d[1])] = d[1]
            step += 1
            rate = 0.01 * (1 - epoch / epochs) + 0.001
            for k, grad in gradients(w, x, mask, y)[1].items():
                grad = np.clip(grad, -1, 1)
                m[k] = 0.9 * m[k] + 0.1 * grad
                v[k] = 0.99 * v[k] + 0.01 * grad * grad
                w[k] = w[k] - (rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-7)).astype(np.float32)
    return w


def label(w: Weights, pages: list[list[Block]]) -> list[np.ndarray]:
    """For each page, which blocks are of the article. Pages are read in groups of like length."""
    out: list[np.ndarray] = [np.zeros(len(p), bool) for p in pages]
    order = sorted(range(len(pages)), key=lambda i: len(pages[i]))
    for s in range(0, len(order), GROUP):
        own = [i for i in order[s : s + GROUP] if pages[i]]
        while own:
            # Groups of long pages are cut smaller, so that a group stays within a million rows' worth of numbers.
            size = max(1, min(len(own), 20_000 // max(1, len(pages[own[-1]]))))
            part, own = own[-size:], own[:-size]
            p, _ = forward(w, *padded([vectors(pages[i]) for i in part]))
            for i, row in zip(part, p, strict=True):
                out[i] = row[: len(pages[i])] > 0.5
    return out


def main_text(found: list[Block], article: np.ndarray) -> str:
    return " ".join(b.text for b, a in zip(found, article, strict=True) if a)


def _extract(w: Weights, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for s in range(0, b.num_rows, 4 * GROUP):
            part = b.slice(s, 4 * GROUP)
            pages = [blocks(h or "") for h in part.column(2).to_pylist()]
            texts, labels = [], label(w, pages)
            for found, article in zip(pages, labels, strict=True):
                texts.append(main_text(found, article))
            counts = [pa.array([f(x) for x in y], pa.int32()) for f, y in ((len, pages), (np.sum, labels))]
            yield pa.RecordBatch.from_arrays(
                [part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), *counts],
                ["id", "url", "text", "n_chars", "n_blocks", "n_article"],
            )


def extract(pages: DataFrame, *, id_col: str = "page_id", url: str = "url", html: str = "html", weights: Weights | None = None) -> DataFrame:
    """One row per page: id_col, url, text, n_chars, n_blocks, n_article.

    Null or empty html, and pages without an article, give an empty text. Repeated rows stay; an empty table gives an empty
    result. No exchange; a task holds the pages of one Arrow batch."""
    slim = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url).cast("string").alias("url"), F.col(html).cast("string").alias("html"))
    out = slim.mapInArrow(partial(_extract, weights or trained()), "id long, url string, text string, n_chars long, n_blocks int, n_article int")
    return out.withColumnRenamed("id", id_col)


def op4_html_extraction(spark, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
