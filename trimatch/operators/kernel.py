"""Numpy kernels: closing a dense bounds map, and staged elimination for one target or one pair of sets.

lb, ub are symmetric n x n arrays with a zero diagonal; an unknown pair starts at 0 and infinity."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np

CLOSEST, FARTHEST, WITHIN, BEYOND = ("k_closest", "closest"), ("k_farthest", "farthest"), ("within",), ("beyond",)
KINDS = CLOSEST + WITHIN + FARTHEST + BEYOND
#: Relative slack against rounding noise where a bound is compared with a threshold.
SLACK = 1e-9
#: Which objects the start step pays for.
STARTS = ("first", "random", "pick", "centres")


def seed_dense(n: int, i: np.ndarray, j: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    lb, ub = np.zeros((n, n)), np.full((n, n), np.inf)
    lb[i, j] = lb[j, i] = ub[i, j] = ub[j, i] = d
    np.fill_diagonal(lb, 0)
    np.fill_diagonal(ub, 0)
    return lb, ub


def through(lb: np.ndarray, ub: np.ndarray, z: int) -> tuple[np.ndarray, np.ndarray]:
    """The bounds of all pairs over one intermediate object z."""
    u, low = ub[:, z], lb[:, z]
    with np.errstate(invalid="ignore"):
        gap = low[:, None] - u[None, :]
    return np.maximum(gap, gap.T), u[:, None] + u[None, :]


def close_dense(lb: np.ndarray, ub: np.ndarray, upto: int | None = None) -> None:
    """Tighten both arrays in place over the first `upto` intermediates (all by default). An intermediate that is known to
    nobody else can be skipped."""
    for z in range(len(lb) if upto is None else upto):
        if np.isfinite(ub[z]).sum() > 1:
            low, high = through(lb, ub, z)
            np.maximum(lb, low, out=lb)
            np.minimum(ub, high, out=ub)


def refresh_all(lb: np.ndarray, ub: np.ndarray, x: int, y: int, w: float) -> int:
    """Tighten every pair by a new edge {x, y} of weight w, in place; returns how many pairs changed."""
    before = (lb.copy(), ub.copy())
    lb[x, y] = lb[y, x] = ub[x, y] = ub[y, x] = w
    for p, q in ((x, y), (y, x)):
        up, uq, lp, lq = before[1][:, p, None], before[1][None, q], before[0][:, p, None], before[0][None, q]
        np.minimum(ub, up + w + uq, out=ub)
        np.maximum(lb, np.maximum(w - up - uq, np.maximum(lp - w - uq, lq - w - up)), out=lb)
    np.maximum(lb, lb.T, out=lb)
    np.minimum(ub, ub.T, out=ub)
    np.fill_diagonal(lb, 0)
    np.fill_diagonal(ub, 0)
    return int(((lb > before[0]) | (ub < before[1])).sum() // 2)


@dataclass(frozen=True)
class Spec:
    """What is asked. k for the k kinds (1 for closest and farthest), eps for within and beyond."""

    kind: str
    k: int = 1
    eps: float | None = None
    inclusive: bool = False
    ties: str = "id"
    exclude_self: bool = True
    start: str = "first"
    accept_by_bound: bool = False

    def __post_init__(self):
        if self.kind not in KINDS:
            raise ValueError(f"kind must be one of {KINDS}")
        if self.ranked:
            if self.eps is not None:
                raise ValueError("a ranked query takes no eps")
            if self.k < 1 or (self.kind in ("closest", "farthest") and self.k != 1):
                raise ValueError("k must be at least 1, and 1 for closest and farthest")
        elif self.eps is None or self.eps < 0:
            raise ValueError("within and beyond need eps >= 0")
        if self.ties not in ("id", "any", "all"):
            raise ValueError("ties must be id, any or all")
        if self.start not in STARTS:
            raise ValueError(f"start must be one of {STARTS}")
        if self.accept_by_bound and self.ranked:
            raise ValueError("only within and beyond accept by bound")

    @property
    def ranked(self) -> bool:
        return self.kind in CLOSEST + FARTHEST

    @property
    def near(self) -> bool:
        return self.kind in CLOSEST + WITHIN

    def is_answer(self, d: np.ndarray) -> np.ndarray:
        if self.near:
            return d <= self.eps if self.inclusive else d < self.eps
        return d >= self.eps if self.inclusive else d > self.eps

    def alive(self, lb: np.ndarray, ub: np.ndarray, xi: float) -> np.ndarray:
        """Which objects the bounds cannot rule out."""
        t = xi if self.ranked else self.eps
        loose = self.ties != "any" if self.ranked else self.inclusive
        if not np.isfinite(t):
            return np.ones(len(lb), bool)
        slack = SLACK * max(1.0, abs(t))
        if self.near:
            return lb <= t + slack if loose else lb < t
        return ub >= t - slack if loose else ub > t


RULES = ("LLB", "GLB", "LUB", "GUB", "random", "auto", "hybrid", "middle")


def order_keys(rule: str, lb: np.ndarray, ub: np.ndarray, ids: np.ndarray, near: bool, dice: np.ndarray, hint: np.ndarray | None = None) -> np.ndarray:
    """Places in the order in which a rule picks them; ties go by id. hint: an attribute's estimate, used after lb (hybrid)."""
    if rule == "auto":
        rule = "LLB" if near else "GUB"
    keys = {"LLB": (lb, ub), "GLB": (-lb, ub), "LUB": (ub, -lb), "GUB": (-ub, -lb), "random": (dice,), "hybrid": (lb, hint if hint is not None else ub), "middle": (lb + np.where(np.isfinite(ub), ub, 1e300),)}[rule]
    return np.lexsort((ids, *reversed(keys)))


@dataclass
class Run:
    """What a staged query did."""

    answers: list[tuple[int, float | None]]
    #: (stage, picked, live afterwards, threshold, paid so far); stage 0 is the start step.
    trace: list[tuple[int, int, int, float, int]] = field(default_factory=list)
    order: list[int] = field(default_factory=list)
    #: The distances paid for, in that order.
    dists: list[float] = field(default_factory=list)
    pair_updates: int = 0
    work_slots: int = 0

    @property
    def paid(self) -> int:
        return len(self.order)


def run_query(
    pay: Callable[[np.ndarray], np.ndarray],
    lb: np.ndarray,
    ub: np.ndarray,
    ids: np.ndarray,
    spec: Spec,
    *,
    rule: str = "auto",
    scope: str = "target",
    width: int = 1,
    delay: int = 0,
    seed: int = 0,
    first: list[int] | None = None,
    hint: np.ndarray | None = None,
    bound: float | None = None,
) -> Run:
    """Staged elimination for one target. pay(places) gives exact distances and is called once for every object at most.

    The first `delay` stages pay one object, later ones `width`. scope: "all" refreshes the whole augmented map, "target" the
    target's row, "live" the row's live entries. first: places to pay in the start step (else spec.start: "first" the least ids, "random",
    "pick" one after another by the rule). hint: an estimate for each place (hybrid). bound: a threshold carried from elsewhere."""
    n = len(ids)
    tlb, tub, dist = np.zeros(n), np.full(n, np.inf), np.full(n, np.nan)
    live = np.ones(n, bool)
    run = Run([])
    if scope == "all":
        glb, gub = (np.pad(a, ((0, 1), (0, 1)), constant_values=f) for a, f in ((lb, 0.0), (ub, np.inf)))
        gub[n, n] = 0
    dice = lambda stage: np.random.default_rng([seed, int(ids.sum()) % (1 << 31), stage]).random(n)
    worst = (np.inf if spec.near else -np.inf) if bound is None else bound
    xi = worst

    def take(places: np.ndarray) -> None:
        nonlocal tlb, tub, xi
        w = pay(places)
        dist[places], live[places] = w, False
        run.order += [int(p) for p in places]
        run.dists += [float(d) for d in w]
        if scope == "all":
            for p, d in zip(places, w, strict=True):
                run.pair_updates += refresh_all(glb, gub, n, int(p), float(d))
            tlb, tub = glb[n, :n].copy(), gub[n, :n].copy()
        else:
            low = np.maximum(w[:, None] - ub[places], lb[places] - w[:, None]).max(0)
            high = (w[:, None] + ub[places]).min(0)
            at = live if scope == "live" else np.isnan(dist)
            run.pair_updates += int(at.sum()) * len(places)
            tlb, tub = np.where(at, np.maximum(tlb, low), tlb), np.where(at, np.minimum(tub, high), tub)
        tlb[places] = tub[places] = w
        if spec.ranked:
            known = np.sort(dist[~np.isnan(dist)])
            if len(known) >= spec.k:
                xi = min(worst, known[spec.k - 1]) if spec.near else max(worst, known[-spec.k])

    def drop() -> None:
        live[~spec.alive(tlb, tub, xi)] = False
        if spec.accept_by_bound and not spec.ranked:
            live[sure()] = False

    def sure() -> np.ndarray:
        unpaid = np.isnan(dist)
        return unpaid & (tub < spec.eps if spec.near else tlb > spec.eps)

    if spec.ranked and n:
        k = min(spec.k, n)
        order = np.argsort(ids, kind="stable") if spec.start != "random" else np.argsort(dice(0), kind="stable")
        if first:
            order = np.array([*first, *[p for p in order if p not in set(first)]])
        if spec.start == "pick" and not first:
            take(order[:1])
            for _ in range(k - 1):
                at = np.flatnonzero(live)
                take(at[order_keys(rule, tlb[at], tub[at], ids[at], spec.near, dice(0)[at], None if hint is None else np.abs(hint[at]))[:1]])
        else:
            take(order[:k])
        drop()
        run.trace.append((0, k, int(live.sum()), xi, run.paid))
    else:
        run.trace.append((0, 0, n, float(spec.eps or 0), 0))
    stage = 0
    while live.any():
        stage += 1
        p = 1 if stage <= delay else width
        run.work_slots += p
        at = np.flatnonzero(live)
        picked = at[order_keys(rule, tlb[at], tub[at], ids[at], spec.near, dice(stage)[at], None if hint is None else np.abs(hint[at]))[:p]]
        take(picked)
        drop()
        run.trace.append((stage, len(picked), int(live.sum()), xi if spec.ranked else float(spec.eps), run.paid))
    paid = np.flatnonzero(~np.isnan(dist))
    if spec.ranked:
        order = paid[np.lexsort((ids[paid], dist[paid] if spec.near else -dist[paid]))]
        chosen = order[: spec.k]
        if spec.ties == "all" and len(chosen):
            edge = dist[chosen[-1]]
            chosen = order[dist[order] <= edge] if spec.near else order[dist[order] >= edge]
        run.answers = [(int(ids[p]), float(dist[p])) for p in chosen]
    else:
        run.answers = [(int(ids[p]), float(dist[p])) for p in paid if spec.is_answer(dist[p])]
        if spec.accept_by_bound:
            run.answers += [(int(ids[p]), None) for p in np.flatnonzero(sure())]
        run.answers.sort()
    return run


def run_join(
    pay: Callable[[int, np.ndarray], np.ndarray],
    lb: np.ndarray,
    ub: np.ndarray,
    n_left: int,
    *,
    eps: float | None = None,
    near: bool = True,
    k: int = 1,
    rule: str = "auto",
    scope: str = "all",
    seed: int = 0,
    bound: float | None = None,
) -> tuple[list[tuple[int, int, float]], int]:
    """Closest (farthest) k pairs across two sets, or all pairs within (beyond) eps, over a coupled map whose first n_left places
    are the driving set. Returns (left, right, distance) and the number of pairs paid. bound: a threshold known beforehand."""
    n = len(lb)
    lb, ub = lb.copy(), ub.copy()
    right = np.arange(n_left, n)
    best: list[tuple[float, int, int]] = []
    paid = 0
    xi = (np.inf if near else -np.inf) if bound is None else bound
    for t in range(n_left):
        done = np.zeros(len(right), bool)
        stage = 0
        while True:
            limit = xi if eps is None else eps
            if eps is None:
                alive = lb[t, n_left:] <= limit + SLACK * max(1.0, abs(limit)) if near and np.isfinite(limit) else ub[t, n_left:] >= limit - SLACK * max(1.0, abs(limit)) if np.isfinite(limit) else np.ones(len(right), bool)
            else:
                alive = lb[t, n_left:] < limit if near else ub[t, n_left:] > limit
            at = np.flatnonzero(alive & ~done)
            if not len(at):
                break
            stage += 1
            dice = np.random.default_rng([seed, t, stage]).random(len(at))
            j = at[order_keys(rule, lb[t, n_left + at], ub[t, n_left + at], at, near, dice)[0]]
            w = float(pay(t, np.array([j]))[0])
            paid += 1
            done[j] = True
            if eps is None:
                best.append((w, t, int(j)))
                best.sort(key=lambda b: (b[0] if near else -b[0], b[1], b[2]))
                del best[k:]
                if len(best) == k:
                    xi = min(xi, best[-1][0]) if near else max(xi, best[-1][0])
            elif (w < eps) if near else (w > eps):
                best.append((w, t, int(j)))
            y = n_left + j
            if scope == "all":
                refresh_all(lb, ub, t, y, w)
            else:
                low = np.maximum(w - ub[y, n_left:], lb[y, n_left:] - w)
                lb[t, n_left:] = np.where(done, lb[t, n_left:], np.maximum(lb[t, n_left:], low))
                ub[t, n_left:] = np.where(done, ub[t, n_left:], np.minimum(ub[t, n_left:], w + ub[y, n_left:]))
    return [(t, j, w) for w, t, j in best], paid
