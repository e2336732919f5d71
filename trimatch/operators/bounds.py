"""Bounds maps: rows (i, j, lb, ub, exact) with i > j; an absent pair has the bounds 0 and infinity."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.operators import kernel
from trimatch.operators.known import canonical, mirrored
from trimatch.plans.storage import Workspace

#: Objects that one task may close densely: two arrays of 9 million doubles.
MAX_LOCAL = 3000
MAP = "i long, j long, lb double, ub double, exact boolean"


def seed_bounds(known: DataFrame, ids: DataFrame) -> DataFrame:
    """All pairs of ids (obj_id) before any closing: the distance where known, else 0 and infinity."""
    pairs = ids.select(F.col("obj_id").alias("i")).join(ids.select(F.col("obj_id").alias("j")), F.col("i") > F.col("j"))
    d = pairs.join(canonical(known), ["i", "j"], "left")
    return d.select("i", "j", F.coalesce("d", F.lit(0.0)).alias("lb"), F.coalesce("d", F.lit(float("inf"))).alias("ub"), F.col("d").isNotNull().alias("exact"))


def density(known: DataFrame, n: int) -> float:
    """Known pairs over all pairs."""
    return canonical(known).distinct().count() / (n * (n - 1) / 2) if n > 1 else 1.0


def tightness(bounds: DataFrame) -> DataFrame:
    """One row: pairs, mean gap of the finite bounds, share of useful lower bounds, share exact."""
    return bounds.agg(
        F.count("*").alias("pairs"),
        F.avg(F.when(F.col("ub") < F.lit(float("inf")), F.col("ub") - F.col("lb"))).alias("mean_gap"),
        F.avg((F.col("lb") > 0).cast("double")).alias("useful_share"),
        F.avg(F.col("exact").cast("double")).alias("exact_share"),
    )


def through(bounds: DataFrame, z: int) -> DataFrame:
    """(i, j, lb, ub): the bounds of pairs over the one intermediate object z."""
    to_z = mirrored(bounds.select("i", "j", "lb", "ub")).filter(F.col("j") == z)
    a, b = (to_z.select(F.col("i").alias(n), F.col("lb").alias(f"l{n}"), F.col("ub").alias(f"u{n}")) for n in "ij")
    pairs = a.join(b, F.col("i") > F.col("j"))
    return pairs.select("i", "j", F.greatest(F.col("li") - F.col("uj"), F.col("lj") - F.col("ui"), F.lit(0.0)).alias("lb"), (F.col("ui") + F.col("uj")).alias("ub"))


def _close_group(known: pd.DataFrame, ids: np.ndarray, upto: int | None) -> pd.DataFrame:
    at = {v: n for n, v in enumerate(ids)}
    i, j = known["i"].map(at).to_numpy(), known["j"].map(at).to_numpy()
    lb, ub = kernel.seed_dense(len(ids), i, j, known["d"].to_numpy(float))
    exact = np.zeros(lb.shape, bool)
    exact[i, j] = exact[j, i] = True
    kernel.close_dense(lb, ub, upto)
    p, q = np.tril_indices(len(ids), -1)
    keep = np.isfinite(ub[p, q]) | (lb[p, q] > 0)
    return pd.DataFrame({"i": ids[p], "j": ids[q], "lb": lb[p, q], "ub": ub[p, q], "exact": exact[p, q]})[keep]


def _local(known: DataFrame, upto: int | None) -> DataFrame:
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(np.r_[pdf["i"].to_numpy(), pdf["j"].to_numpy()])
        if len(ids) > MAX_LOCAL:
            raise ValueError(f"{len(ids)} objects in one group; close by blocks or split the database")
        return _close_group(pdf, ids, upto)

    return known.withColumn("_g", F.lit(0)).groupBy("_g").applyInPandas(lambda pdf: run(pdf), MAP)


def square_min_plus(ub: DataFrame) -> DataFrame:
    """One min-plus squaring of rows (i, j, u) given in both orientations with the diagonal."""
    left = ub.select("i", F.col("j").alias("z"), F.col("u").alias("u1"))
    right = ub.select(F.col("i").alias("z"), "j", F.col("u").alias("u2"))
    return left.join(right, "z").groupBy("i", "j").agg(F.min(F.col("u1") + F.col("u2")).alias("u"))


def _relational(known: DataFrame, ws: Workspace) -> DataFrame:
    """The closed form: ub is the min-plus closure; lb(i, j) is the greatest w(a, b) - ub(i, a) - ub(b, j) over known {a, b}."""
    edges = mirrored(canonical(known))
    ids = edges.select("i").distinct()
    n = ids.count()
    ub = ws.save(edges.select("i", "j", F.col("d").alias("u")).unionByName(ids.select("i", F.col("i").alias("j"), F.lit(0.0).alias("u"))), "ub-0")
    state = None
    for k in range(max(1, math.ceil(math.log2(max(2, n))))):
        ub = ws.save(square_min_plus(ub), f"ub-{k + 1}")
        now = tuple(ub.agg(F.count("*"), F.sum("u")).first())
        if now == state:
            break
        state = now
    half = edges.select(F.col("i").alias("a"), F.col("j").alias("b"), "d").join(ub.select("i", F.col("j").alias("a"), "u"), "a")
    half = half.groupBy("i", "b").agg(F.max(F.col("d") - F.col("u")).alias("g"))
    lower = half.join(ub.select(F.col("i").alias("b"), "j", F.col("u").alias("u2")), "b").groupBy("i", "j").agg(F.max(F.col("g") - F.col("u2")).alias("l"))
    lower = lower.select(F.greatest("i", "j").alias("i"), F.least("i", "j").alias("j"), "l").filter("i > j").groupBy("i", "j").agg(F.greatest(F.lit(0.0), F.max("l")).alias("lb"))
    upper = ub.filter("i > j").select("i", "j", F.col("u").alias("ub"))
    exact = canonical(known).select("i", "j", F.lit(True).alias("exact"))
    return upper.join(lower, ["i", "j"], "left").join(exact, ["i", "j"], "left").select("i", "j", F.coalesce("lb", F.lit(0.0)).alias("lb"), "ub", F.coalesce("exact", F.lit(False)).alias("exact"))


TILE = "bi int, bj int, side int, lb binary, ub binary"


def _pack(bi: int, bj: int, b: int, lb: np.ndarray, ub: np.ndarray) -> pd.DataFrame:
    return pd.DataFrame({"bi": [bi], "bj": [bj], "side": [b], "lb": [lb.tobytes()], "ub": [ub.tobytes()]})


def _unpack(row, side: int, which: str = "") -> tuple[np.ndarray, np.ndarray]:
    return tuple(np.frombuffer(row[f"{which}{x}"], float).reshape(side, side).copy() for x in ("lb", "ub"))


def _settle(lb, ub, pl, pu, pivot_first: bool):
    """Close a tile in the pivot's row (pivot_first) or column over the pivot block's objects, one after another."""
    for z in range(len(pl)):
        if pivot_first:
            u1, l1, u2, l2 = pu[:, z, None], pl[:, z, None], ub[None, z], lb[None, z]
        else:
            u1, l1, u2, l2 = ub[:, z, None], lb[:, z, None], pu[None, z], pl[None, z]
        with np.errstate(invalid="ignore"):
            lb, ub = np.maximum(lb, np.maximum(l1 - u2, l2 - u1)), np.minimum(ub, u1 + u2)
    return lb, ub


def _combine(lb, ub, il, iu, jl, ju):
    for z in range(il.shape[1]):
        with np.errstate(invalid="ignore"):
            lb = np.maximum(lb, np.maximum(il[:, z, None] - ju[None, z], jl[None, z] - iu[:, z, None]))
        ub = np.minimum(ub, iu[:, z, None] + ju[None, z])
    return lb, ub


def _blocked(known: DataFrame, ids: DataFrame, b: int, ws: Workspace) -> DataFrame:
    """Tile by tile: each round settles the pivot tile, then its row and column, then the rest. Tiles are rows of two packed arrays."""
    from pyspark.sql import Window

    numbered = ws.save(ids.select("obj_id").distinct().withColumn("n", F.row_number().over(Window.orderBy("obj_id")) - 1), "numbers")
    n = numbered.count()
    blocks = max(1, -(-n // b))
    edges = mirrored(canonical(known))
    at = edges.join(numbered.select(F.col("obj_id").alias("i"), F.col("n").alias("ni")), "i").join(numbered.select(F.col("obj_id").alias("j"), F.col("n").alias("nj")), "j")
    at = at.select((F.col("ni") / b).cast("int").alias("bi"), (F.col("nj") / b).cast("int").alias("bj"), (F.col("ni") % b).alias("r"), (F.col("nj") % b).alias("c"), "d")
    grid = ids.sparkSession.range(blocks).select(F.col("id").cast("int").alias("bi")).crossJoin(ids.sparkSession.range(blocks).select(F.col("id").cast("int").alias("bj")))
    filled = at.unionByName(grid.select("bi", "bj", F.lit(-1).alias("r"), F.lit(-1).alias("c"), F.lit(0.0).alias("d")))

    def make(key, pdf):
        lb, ub = np.zeros((b, b)), np.full((b, b), np.inf)
        pdf = pdf[pdf["r"] >= 0]
        lb[pdf["r"], pdf["c"]] = ub[pdf["r"], pdf["c"]] = pdf["d"]
        if key[0] == key[1]:
            np.fill_diagonal(lb, 0)
            np.fill_diagonal(ub, 0)
        return _pack(int(key[0]), int(key[1]), b, lb, ub)

    tiles = ws.save(filled.groupBy("bi", "bj").applyInPandas(make, TILE), "tiles-0")

    def each(fn):
        def run(frames):
            for f in frames:
                for row in f.to_dict("records"):
                    yield _pack(row["bi"], row["bj"], b, *fn(row))

        return run

    def close_pivot(row):
        lb, ub = _unpack(row, b)
        kernel.close_dense(lb, ub)
        return lb, ub

    named = lambda df, p, *keep: df.select(*keep, F.col("lb").alias(f"{p}lb"), F.col("ub").alias(f"{p}ub"))
    for k in range(blocks):
        pivot = ws.save(tiles.filter((F.col("bi") == k) & (F.col("bj") == k)).mapInPandas(each(close_pivot), TILE), f"pivot-{k}")
        arm = tiles.filter((F.col("bi") == k) != (F.col("bj") == k)).crossJoin(F.broadcast(named(pivot, "p")))
        arm = ws.save(arm.mapInPandas(each(lambda r, k=k: _settle(*_unpack(r, b), *_unpack(r, b, "p"), r["bi"] == k)), TILE), f"arm-{k}")
        rest = tiles.filter((F.col("bi") != k) & (F.col("bj") != k))
        rest = rest.join(named(arm.filter(F.col("bj") == k), "x", "bi"), "bi").join(named(arm.filter(F.col("bi") == k), "y", "bj"), "bj")
        rest = rest.mapInPandas(each(lambda r: _combine(*_unpack(r, b), *_unpack(r, b, "x"), *_unpack(r, b, "y"))), TILE)
        tiles = ws.save(pivot.unionByName(arm).unionByName(rest), f"tiles-{k + 1}")
        for name in (f"tiles-{k}", f"pivot-{k}", f"arm-{k}"):
            ws.drop(name)

    def unroll(frames):
        for f in frames:
            for row in f.to_dict("records"):
                if row["bi"] >= row["bj"]:
                    lb, ub = _unpack(row, b)
                    r, c = np.indices((b, b))
                    r, c = r + row["bi"] * b, c + row["bj"] * b
                    keep = (r > c) & (r < n) & (np.isfinite(ub) | (lb > 0))
                    yield pd.DataFrame({"ni": r[keep], "nj": c[keep], "lb": lb[keep], "ub": ub[keep]})

    rows = tiles.mapInPandas(unroll, "ni int, nj int, lb double, ub double")
    rows = rows.join(numbered.select(F.col("n").alias("ni"), F.col("obj_id").alias("i")), "ni").join(numbered.select(F.col("n").alias("nj"), F.col("obj_id").alias("j")), "nj")
    exact = canonical(known).select("i", "j", F.lit(True).alias("exact"))
    return rows.join(exact, ["i", "j"], "left").select("i", "j", "lb", "ub", F.coalesce("exact", F.lit(False)).alias("exact"))


def close_bounds(known: DataFrame, ids: DataFrame | None = None, *, strategy: str = "auto", b: int = 256, upto: int | None = None) -> DataFrame:
    """The tightest bounds that the known distances imply for every pair (rows MAP; pairs without any path are absent).

    strategy: "local" (one task, up to MAX_LOCAL objects), "relational" (joins and aggregates only), "blocked" (tiles of side b),
    "auto". A complete map is returned as it is. upto closes over the first objects only (local)."""
    known = canonical(known)
    ws = Workspace(known.sparkSession, "closure")
    ids = ids if ids is not None else mirrored(known).select(F.col("i").alias("obj_id")).distinct()
    n = ids.count()
    if density(known, n) >= 1:
        return known.select("i", "j", F.col("d").alias("lb"), F.col("d").alias("ub"), F.lit(True).alias("exact"))
    if strategy == "auto":
        from trimatch.plans.planner import choose_closure

        strategy = choose_closure(n)
    if strategy == "local":
        return _local(known, upto)
    if strategy == "relational":
        return _relational(known, ws)
    if strategy == "blocked":
        return _blocked(known, ids, min(b, max(1, n)), ws)
    raise ValueError(f"{n} objects are too many for one map: split the database (partitioned_match)")


def enumerate_bounds(known: DataFrame, max_len: int = 6) -> DataFrame:
    """(i, j, lb, ub) from every simple path of at most max_len edges: exponential, to test the closures on tiny graphs."""
    edges = mirrored(canonical(known))
    edges.createOrReplaceTempView("_trimatch_edges")
    paths = known.sparkSession.sql(f"""
        WITH RECURSIVE p(i, j, seen, total, top, hops) AS (
          SELECT i, j, array(i, j), d, d, 1 FROM _trimatch_edges
          UNION ALL
          SELECT p.i, e.j, concat(p.seen, array(e.j)), p.total + e.d, greatest(p.top, e.d), p.hops + 1
          FROM p JOIN _trimatch_edges e ON p.j = e.i WHERE NOT array_contains(p.seen, e.j) AND p.hops < {int(max_len)}
        ) SELECT i, j, greatest(0D, max(2 * top - total)) AS lb, min(total) AS ub FROM p WHERE i > j GROUP BY i, j""")
    return paths


def couple_maps(left: DataFrame, right: DataFrame) -> DataFrame:
    """One map over two sets, ids tagged by side: (side_i, i, side_j, j, lb, ub, exact). Cross pairs are absent: 0 and infinity."""
    tag = lambda df, s: df.select(F.lit(s).alias("side_i"), "i", F.lit(s).alias("side_j"), "j", "lb", "ub", "exact")
    return tag(left, "R").unionByName(tag(right, "S"))


def refresh(bounds: DataFrame, edges: DataFrame, ids: DataFrame, *, scope: str = "all", target: int | None = None) -> DataFrame:
    """The map after new edges (i, j, d).

    Edges are laid star by star: those around one object x first give the row of x, then every pair is tightened over x, which is
    exact, as a path meets x once. An inserted object with all its distances is one round. scope "all" tightens every pair that isn't
    exact; "target" only pairs with `target`, an end of every edge, leaving the others' bounds as they are."""
    full = ids.select(F.col("obj_id").alias("i")).join(ids.select(F.col("obj_id").alias("j")), F.col("i") > F.col("j")).join(bounds, ["i", "j"], "left")
    inf = F.lit(float("inf"))
    full = full.select("i", "j", F.coalesce("lb", F.lit(0.0)).alias("lb"), F.coalesce("ub", inf).alias("ub"), F.coalesce("exact", F.lit(False)).alias("exact"))
    ws = Workspace(bounds.sparkSession, "refresh")
    new = ws.save(_stars(canonical(edges).filter("i <> j").groupBy("i", "j").agg(F.min("d").alias("d")), target if scope != "all" else None), "edges")
    centres = [r["x"] for r in new.groupBy("x").agg(F.min(F.least("x", "y")).alias("_")).orderBy("x").limit(MAX_STARS + 1).collect()]
    if len(centres) > MAX_STARS:
        raise ValueError(f"new distances around more than {MAX_STARS} objects: rebuild the map instead")
    for n, x in enumerate(centres):
        both = mirrored(full.select("i", "j", "lb", "ub")).unionByName(ids.select(F.col("obj_id").alias("i"), F.col("obj_id").alias("j"), F.lit(0.0).alias("lb"), F.lit(0.0).alias("ub")))
        star = new.filter(F.col("x") == x).select(F.col("y").alias("i"), "d")
        # The row of x: over each new edge, and what it was.
        over = both.join(star, "i").select("j", F.greatest(F.col("d") - F.col("ub"), F.col("lb") - F.col("d")).alias("lb"), (F.col("d") + F.col("ub")).alias("ub"))
        row = over.unionByName(both.filter(F.col("i") == x).select("j", "lb", "ub")).groupBy("j").agg(F.greatest(F.lit(0.0), F.max("lb")).alias("lb"), F.min("ub").alias("ub"))
        row = ws.save(row.filter(F.col("j") != x).join(star.withColumnRenamed("i", "j"), "j", "left"), f"row-{n}")
        # Pairs with x take the row, with its paid distances; the others are tightened over x.
        p, q = (row.select(F.col("j").alias(s), F.col("lb").alias(f"{s}_lb"), F.col("ub").alias(f"{s}_ub"), F.col("d").alias(f"{s}_d")) for s in ("i", "j"))
        wide = full.join(p, "i", "left").join(q, "j", "left")
        own = (F.col("i") == x) | (F.col("j") == x)
        paid = F.when(F.col("i") == x, F.col("j_d")).when(F.col("j") == x, F.col("i_d"))
        side = lambda c: F.when(F.col("i") == x, F.col(f"j_{c}")).otherwise(F.col(f"i_{c}"))
        low = F.when(own, side("lb")).otherwise(F.greatest(F.col("i_lb") - F.col("j_ub"), F.col("j_lb") - F.col("i_ub")) if scope == "all" else F.col("lb"))
        high = F.when(own, side("ub")).otherwise(F.col("i_ub") + F.col("j_ub") if scope == "all" else F.col("ub"))
        full = ws.save(
            wide.select(
                "i", "j",
                F.when(F.col("exact"), F.col("lb")).otherwise(F.coalesce(paid, F.greatest("lb", low))).alias("lb"),
                F.when(F.col("exact"), F.col("ub")).otherwise(F.coalesce(paid, F.least("ub", high))).alias("ub"),
                (F.col("exact") | paid.isNotNull()).alias("exact"),
            ), f"map-{n}",
        )
        ws.drop(f"map-{n - 1}") if n else None
    return full.filter("lb > 0 or ub < double('Infinity')")


#: Objects around which one refresh may lay new edges: each is a round.
MAX_STARS = 1000


def _stars(edges: DataFrame, target: int | None) -> DataFrame:
    """(x, y, d): every new edge under one of its ends, the target or the end with more new edges."""
    if target is not None:
        return edges.select(F.lit(target).cast("long").alias("x"), F.when(F.col("i") == target, F.col("j")).otherwise(F.col("i")).alias("y"), "d")
    degree = mirrored(edges).groupBy("i").agg(F.count("*").alias("n"))
    at = edges.join(degree.select("i", F.col("n").alias("ni")), "i").join(degree.select(F.col("i").alias("j"), F.col("n").alias("nj")), "j")
    first = F.col("ni") >= F.col("nj")
    return at.select(F.when(first, F.col("i")).otherwise(F.col("j")).alias("x"), F.when(first, F.col("j")).otherwise(F.col("i")).alias("y"), "d")


def coupled_map(known: DataFrame, ids: DataFrame, blocks: int) -> DataFrame:
    """Close each diagonal tile of a grid of `blocks` = side * side tiles by itself, then add the straddling distances by incremental
    refresh. Equal to the closure of all known distances. Up to MAX_LOCAL objects the coupling runs in one task; beyond, the same map
    comes from rounds over distributed tiles of that grid (close_bounds, "blocked")."""
    side = max(1, int(math.isqrt(blocks)))
    n = ids.count()
    if n > MAX_LOCAL:
        return close_bounds(known, ids, strategy="blocked", b=-(-n // side))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        all_ids = np.sort(pdf.loc[pdf["j"].isna(), "i"].to_numpy(np.int64))
        if len(all_ids) > MAX_LOCAL:
            raise ValueError("too many objects for one coupled map")
        k = pdf[~pdf["j"].isna()]
        i, j, d = np.searchsorted(all_ids, k["i"]), np.searchsorted(all_ids, k["j"].astype(np.int64)), k["d"].to_numpy(float)
        tile = np.arange(len(all_ids)) * side // max(1, len(all_ids))
        lb, ub = kernel.seed_dense(len(all_ids), i[tile[i] == tile[j]], j[tile[i] == tile[j]], d[tile[i] == tile[j]])
        for t in range(side):
            at = np.flatnonzero(tile == t)
            sub = np.ix_(at, at)
            l2, u2 = lb[sub].copy(), ub[sub].copy()
            kernel.close_dense(l2, u2)
            lb[sub], ub[sub] = l2, u2
        for a, c, w in zip(i[tile[i] != tile[j]], j[tile[i] != tile[j]], d[tile[i] != tile[j]], strict=True):
            kernel.refresh_all(lb, ub, int(a), int(c), float(w))
        exact = np.zeros(lb.shape, bool)
        exact[i, j] = exact[j, i] = True
        p, q = np.tril_indices(len(all_ids), -1)
        keep = np.isfinite(ub[p, q]) | (lb[p, q] > 0)
        return pd.DataFrame({"i": all_ids[p], "j": all_ids[q], "lb": lb[p, q], "ub": ub[p, q], "exact": exact[p, q]})[keep]

    rows = canonical(known).unionByName(ids.select(F.col("obj_id").alias("i"), F.lit(None).cast("long").alias("j"), F.lit(None).cast("double").alias("d")))
    return rows.withColumn("_g", F.lit(0)).groupBy("_g").applyInPandas(lambda pdf: run(pdf), MAP)
