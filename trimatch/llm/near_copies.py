"""Near copies by the exact Jaccard similarity of word shingle sets, without missing a pair.

Two sets with a Jaccard similarity of at least num / den share at least num / den of either. So with all shingles in one order, each
pair meets in a shingle among the first n - ceil(n num / den) + 1 of both (n: the size of a set), and at their first common
shingle neither has so many shingles behind it that too few are left. Candidates are the pairs that these two conditions and
the sizes allow; each is confirmed by the intersection of the whole sets.

1. Order. Shingles go by how often they occur, the rare ones first: counted in 2**COUNTER_BITS cells that are summed over the
   cluster (a megabyte, whatever the input). The order only decides how many candidates there are, never which pairs are found.
2. Stars. Each shingle's documents are first compared with the one that has the fewest shingles before it, which links most of a
   large group of near copies by pairs that grow with the group.
3. Rest. Sets that meet and aren't in one component yet are put into groups, and each is told by what sets it apart from its group's
   common set (the shingles that over half of the group have). Two sets are similar enough if, and only if, these differences share
   enough for their sizes: nothing where both are small, which is a link without a look at the sets, and else at least one
   shingle. So pairs are made of sets that share a rare difference, and not of all that a large group holds: what its members have
   in common makes none.

Sets are folded before, and are compared as XXH64 values of shingles.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trimatch.llm.batches import slices
from trimatch.llm.components import star_forest
from trimatch.llm.rows import apply_keys, matching, with_key
from trimatch.llm.simhash import shingle_hashes
from trimatch.plans.storage import Workspace

COUNTER_BITS = 20
#: Counters travel in so many rows.
COUNTER_ROWS = 256


def _set(text: str | None, words: int) -> np.ndarray:
    return np.unique(np.array(shingle_hashes(text or "", words), dtype=np.uint64)).view(np.int64)


def _name(h: np.ndarray) -> np.ndarray:
    """128 bits of the set's hash; the first 64 are its node."""
    return np.frombuffer(hashlib.blake2b(h.tobytes(), digest_size=16).digest(), dtype=np.int64)


def _lists(found: list[np.ndarray]) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, found)]), pa.int32()), pa.array(np.concatenate(found), pa.int64()))


def _sets(words: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, text) -> (node, shingles): the sorted set."""
    for b in slices(batches):
        yield pa.RecordBatch.from_arrays([b.column(0), _lists([_set(t, words) for t in b.column(1).to_pylist()])], ["node", "shingles"])


def _cells(h: np.ndarray) -> np.ndarray:
    return (h.view(np.uint64) >> np.uint64(64 - COUNTER_BITS)).astype(np.int64)


def _counted(words: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(1 << COUNTER_BITS, dtype=np.int64)
    for b in slices(batches):
        found = [_set(t, words) for t in b.column(0).to_pylist()]
        total += np.bincount(_cells(np.concatenate(found)), minlength=len(total))
    rows = total.reshape(COUNTER_ROWS, -1)
    yield pa.RecordBatch.from_arrays([pa.array(range(COUNTER_ROWS), pa.int32()), pa.array([r.tobytes() for r in rows], pa.binary())], ["i", "v"])


def _summed(table: pa.Table) -> pa.Table:
    v = sum(np.frombuffer(x.as_py(), dtype=np.int64) for x in table.column("v"))
    return pa.table({"i": table.column("i")[:1].cast(pa.int32()), "v": pa.array([v.tobytes()], pa.binary())})


def _levels(texts: DataFrame, words: int) -> np.ndarray:
    """For each cell, how common its shingles are: quarters of powers of two of the count."""
    rows = texts.mapInArrow(partial(_counted, words), "i int, v binary").groupBy("i").applyInArrow(_summed, "i int, v binary").collect()
    if not rows:
        return np.zeros(1 << COUNTER_BITS, dtype=np.uint8)
    return np.rint(4 * np.log2(1 + np.concatenate([np.frombuffer(r["v"], dtype=np.int64) for r in sorted(rows)]))).astype(np.uint8)


PRINTS = "id long, th long, node long, more long, n int, prefix array<long>"


def _prefixes(levels, words: int, num: int, den: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, th, text) -> PRINTS; prefix: the shingles, in order, that a partner must share one of."""
    levels = levels.value
    for b in slices(batches):
        found = [_set(t, words) for t in b.column(2).to_pylist()]
        names = np.array([_name(h) for h in found], dtype=np.int64).reshape(-1, 2)
        first = [h[np.lexsort((h, levels[_cells(h)]))[: len(h) - -(-len(h) * num // den) + 1]] for h in found]
        n = pa.array([len(h) for h in found], pa.int32())
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(names[:, 0]), pa.array(names[:, 1]), n, _lists(first)], ["id", "th", "node", "more", "n", "prefix"])


@dataclass(frozen=True)
class Meeting:
    """Whether two sets that met under a key may be similar enough, by marks (columns with their types) that the rows carry beside key and
    node: matrix for the arrays of one side against those of another, native (for stars) for two rows' Columns."""

    marks: dict[str, str]
    matrix: Callable[[list[np.ndarray], list[np.ndarray]], np.ndarray]
    native: Callable[[list[Column], list[Column]], Column] | None = None

    @property
    def schema(self) -> str:
        """What met gives: each row with the first row of its key."""
        return ", ".join(["key long, node long", *[f"{c} {t}" for c, t in self.marks.items()], "head long", *[f"head_{c} {t}" for c, t in self.marks.items()]])


def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (key, node, marks...) sorted by key -> Meeting.schema: those of keys with several rows, each with its key's first row. One row
    is held back across batches."""
    held: list[np.ndarray] | None = None
    head: np.ndarray | None = None  # the first row of the held row's key, once several have been seen
    names: list[str] = []
    for b in batches:
        cols = [c.to_numpy() for c in b.columns]
        if not len(cols[0]):
            continue
        own = b.schema.names
        names = [*own, "head", *[f"head_{c}" for c in own[2:]]]
        if held is not None:
            cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
        new = np.r_[True, cols[0][1:] != cols[0][:-1]]
        start = np.maximum.accumulate(np.where(new, np.arange(len(new)), 0))
        alone = new & np.r_[new[1:], False]
        heads = [c[start] for c in cols[1:]]
        if head is not None:
            first = start == 0
            heads = [np.where(first, h, x) for h, x in zip(heads, head, strict=True)]
            alone[0] = False
        out = np.flatnonzero(~alone[:-1])
        yield pa.RecordBatch.from_arrays([pa.array(c[out]) for c in (*cols, *heads)], names)
        head = None if new[-1] else [h[-1] for h in heads]
        held = [c[-1:] for c in cols]
    if held is not None and head is not None:
        yield pa.RecordBatch.from_arrays([pa.array(c) for c in held] + [pa.array(h.reshape(1)) for h in head], names)


def _may(n, pos, n2, pos2, num: int, den: int, least):
    """Whether sets of n and n2 shingles that first meet at these places can be similar enough."""
    return least(n - pos, n2 - pos2) * (num + den) >= num * (n + n2)


def by_prefix(num: int, den: int) -> Meeting:
    """Sets that meet in a shingle of their prefixes."""
    return Meeting(
        {"n": "int", "pos": "int"}, lambda a, b: _may(a[0][:, None], a[1][:, None], b[0][None], b[1][None], num, den, np.minimum),
        lambda a, b: _may(*a, *b, num, den, F.least),
    )


def by_difference(num: int, den: int, always: Meeting | None) -> Meeting:
    """Sets whose differences share a shingle: w weighs a difference (see weighed), rest of its shingles come from this one on."""

    def matrix(a, b):
        need = a[0][:, None] + b[0][None]
        ok = (need > 0) & (2 * (num + den) * np.minimum(a[1][:, None], b[1][None]) >= need)
        return ok & always.matrix(a[2:], b[2:]) if always else ok

    return Meeting({"w": "long", "rest": "long"} | (always.marks if always else {}), matrix)


def by_weight(meeting: Meeting) -> Meeting:
    """Sets that meet and are similar enough whatever their differences share."""
    return Meeting({"w": "long"} | meeting.marks, lambda a, b: (a[0][:, None] + b[0][None] <= 0) & meeting.matrix(a[1:], b[1:]))


PAIRS = "a long, b long"


def _pairs(meeting: Meeting, node, root, *marks) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of one key's sets of different components that may be similar enough."""
    ok = meeting.matrix(marks, marks) & (root[:, None] != root[None])
    i, j = np.nonzero(np.triu(ok, 1))
    return np.minimum(node[i], node[j]), np.maximum(node[i], node[j])


def _chained(meeting: Meeting, node, root, *marks) -> tuple[np.ndarray, np.ndarray]:
    """As _pairs, but one pair for each set that a chain of them joins to an earlier one: fewer than there are sets."""
    ok = meeting.matrix(marks, marks) & (root[:, None] != root[None])
    first = np.arange(len(ok))
    left = ok.any(0)
    while left.any():
        edge = np.arange(len(ok)) == np.argmax(left)
        reached = edge
        while edge.any():
            edge = ok[edge].any(0) & ~reached
            reached = reached | edge
        first[reached] = np.argmax(left)
        left = left & ~reached
    i = np.flatnonzero(first != np.arange(len(ok)))
    return np.minimum(node[i], node[first[i]]), np.maximum(node[i], node[first[i]])


def _in_runs(take, meeting: Meeting, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (key, node, root, marks...) sorted by key -> what take (_pairs or _chained) finds in each. A key is kept whole; the caller has bounded its rows."""
    held: list[np.ndarray] | None = None

    def within(cols: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        cuts = np.r_[0, np.flatnonzero(cols[0][1:] != cols[0][:-1]) + 1, len(cols[0])]
        for s, e in zip(cuts[:-1], cuts[1:], strict=True):
            if e - s > 1:
                a, b = take(meeting, *[c[s:e] for c in cols[1:]])
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    for b in batches:
        cols = [c.to_numpy(zero_copy_only=False).astype(np.int64) for c in b.columns]
        if held is not None:
            cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
        if not len(cols[0]):
            continue
        earlier = np.flatnonzero(cols[0] != cols[0][-1])
        last = int(earlier[-1]) + 1 if len(earlier) else 0
        held = [c[last:] for c in cols]
        if last:
            yield from within([c[:last] for c in cols])
    if held is not None and len(held[0]):
        yield from within(held)


def _by_blocks(take, meeting: Meeting, table: pa.Table) -> pa.Table:
    a, b = take(meeting, *[table.column(c).to_numpy().astype(np.int64) for c in ("node", "root", *meeting.marks)])
    return pa.table({"a": a, "b": b})


def _similar(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) whose sets have a Jaccard similarity of at least num / den."""
    for c in ("a", "b"):
        pairs = pairs.join(sets.select(F.col("node").alias(c), F.col("shingles").alias(f"_{c}")), c)
    common = F.size(F.array_intersect("_a", "_b"))
    return pairs.filter(common * (num + den) >= num * (F.size("_a") + F.size("_b"))).select("a", "b")


def _by_key(rows: DataFrame) -> DataFrame:
    return rows.repartition(F.col("key")).sortWithinPartitions("key")


def _compared(rows: DataFrame, take, meeting: Meeting, *, limit: int, block: int) -> DataFrame:
    """What take finds among the rows (key, node, root, rows: at least those of the key, marks...) of each key: of few rows in memory, of many
    in pairs of blocks."""
    marks = list(meeting.marks)
    found = _by_key(rows.filter(F.col("rows") <= limit).select("key", "node", "root", *marks)).mapInArrow(partial(_in_runs, take, meeting), PAIRS)
    hot = rows.filter(F.col("rows") > limit)
    if hot.isEmpty():
        return found
    dealt = hot.withColumn("parts", F.ceil(F.col("rows") / block).cast("int"))
    dealt = dealt.withColumn("own", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    dealt = dealt.select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "node", "root", *marks)
    return found.unionByName(dealt.groupBy("key", "i", "j").applyInArrow(lambda table: _by_blocks(take, meeting, table), PAIRS))


def _grouped(several: DataFrame, ws: Workspace, meeting: Meeting, limit: int) -> DataFrame:
    """(node, root, group) of the nodes of several that may have a link to another root, each such pair in one group. A key of many rows is a
    part of one group as it is, so that nothing here grows with the square of its rows."""
    one = Window.partitionBy("key")
    cold = several.filter(F.col("rows") <= limit).select("key", "node", "root", *meeting.marks)
    joined = _by_key(cold).mapInArrow(partial(_in_runs, _chained, meeting), PAIRS)
    hot = several.filter(F.col("rows") > limit).select(F.min("node").over(one).alias("a"), F.col("node").alias("b"))
    joined = ws.save(joined.unionByName(hot).distinct(), "joined")
    forest = star_forest(joined, ws).select(F.col("a").alias("node"), F.col("b").alias("group"))
    nodes = joined.select(F.explode(F.array("a", "b")).alias("node")).distinct().join(several.select("node", "root").distinct(), "node")
    groups = ws.save(nodes.join(forest, "node", "left").select("node", "root", F.coalesce("group", "node").alias("group")), "groups")
    ws.free("joined")
    return groups


def weighed(sets: DataFrame, groups: DataFrame, ws: Workspace, *, num: int, den: int) -> tuple[DataFrame, DataFrame]:
    """What sets the sets (node, shingles) of each group (node, root, group) apart from the shingles that over half of the group have.

    First (node, root, group, w, lightest: the least w of the group), second the shingles of the differences that several nodes of the group
    have: (group, node, shingle, rows: so many have it, rest: so many of these the node has from this one on, the rare ones first).

    With w = (num + den) |difference| - (den - num) |set|, two sets have a Jaccard similarity of at least num / den just when the
    shingles that their differences share, times 2 (num + den), are at least the sum of both w."""
    sized = groups.join(groups.groupBy("group").agg(F.count("*").alias("size")), "group")
    own = ws.save(sets.join(sized, "node"), "grouped")
    rows = own.select("group", "size", "node", F.explode("shingles").alias("shingle"))
    # A shingle that one node has is not in the common set, and no other difference holds it.
    counted = ws.save(rows.withColumn("n", F.count("*").over(Window.partitionBy("group", "shingle"))).filter("n > 1"), "counted")
    common = ws.save(counted.filter("2 * n > size").groupBy("group", "shingle").agg(F.first(F.col("size") - F.col("n")).alias("rows")), "common")
    bases = common.groupBy("group").agg(F.collect_list("shingle").alias("base"))
    apart = own.join(bases, "group", "left").withColumn("base", F.coalesce("base", F.array().cast("array<long>")))
    apart = apart.withColumn("lacks", F.array_except("base", "shingles"))
    w = (num + den) * (F.size("shingles") - F.size("base") + 2 * F.size("lacks")) - (den - num) * F.size("shingles")
    apart = ws.save(apart.select("node", "root", "group", w.cast("long").alias("w"), "lacks"), "apart")
    nodes = apart.drop("lacks").join(apart.groupBy("group").agg(F.min("w").alias("lightest")), "group")
    nodes = ws.save(nodes.select("node", "root", "group", "w", "lightest"), "weights")
    lacks = apart.select("group", "node", F.explode("lacks").alias("shingle")).join(common.filter("rows > 1"), ["group", "shingle"])
    has = counted.filter("2 * n <= size").select("group", "node", "shingle", F.col("n").alias("rows"))
    rare_last = Window.partitionBy("node").orderBy(F.desc("rows"), F.desc("shingle"))
    rows = has.unionByName(lacks.select("group", "node", "shingle", "rows")).withColumn("rest", F.row_number().over(rare_last).cast("long"))
    return nodes, rows


def links(
    sets_of, met: DataFrame, ws: Workspace, *, meeting: Meeting, num: int, den: int, limit: int, block: int, always: Meeting | None = None, own: DataFrame | None = None
) -> DataFrame:
    """Links (a, b) between nodes that join exactly the nodes that a chain of pairs joins which meet, may be similar enough and have a
    Jaccard similarity of at least num / den. sets_of(pairs, name) gives (node, shingles: sorted, without repeats) of the nodes of
    pairs. met: a table saved as "met"; it is removed. always, by marks that own (node, marks...) has for each node: which sets
    meet under some key; without it, all do that are similar enough."""
    marks = list(meeting.marks)
    may = meeting.native([F.col(c) for c in marks], [F.col(f"head_{c}") for c in marks])
    stars = met.filter((F.col("node") != F.col("head")) & may)
    stars = ws.save(stars.select(F.least("node", "head").alias("a"), F.greatest("node", "head").alias("b")).distinct(), "star-pairs")
    linked = ws.save(_similar(stars, sets_of(stars, "star"), num, den), "stars")
    ws.free("star-sets")

    roots = star_forest(linked, ws)
    met = met.join(roots.withColumnRenamed("a", "node"), "node", "left").select("key", "node", F.coalesce("b", "node").alias("root"), *marks)
    # Rows of a key are counted where they meet: no second copy of them is exchanged for a join with their key's counts.
    one = Window.partitionBy("key")
    met = met.withColumns({"rows": F.count("*").over(one), "x": F.min("root").over(one), "y": F.max("root").over(one)}).filter("x <> y").drop("x", "y")
    met = ws.save(met, "several")
    ws.free("met")

    groups = _grouped(met, ws, meeting, limit)
    sets = sets_of(groups.select(F.col("node").alias("a"), F.col("node").alias("b")), "rest")
    nodes, rows = weighed(sets, groups, ws, num=num, den=den)
    light = met.join(nodes.filter("w + lightest <= 0").select("node", "w"), "node").select("*", F.min("w").over(one).alias("least")).filter("w + least <= 0").drop("least")
    sure = ws.save(_compared(light, _chained, by_weight(meeting), limit=limit, block=block).distinct(), "sure")
    rows = rows.join(nodes.drop("group"), "node").filter(2 * (num + den) * F.col("rest") >= F.col("w") + F.col("lightest"))
    if always:
        rows = rows.join(own, "node")
    apart = by_difference(num, den, always)
    rows = ws.save(rows.select(F.xxhash64("group", "shingle").alias("key"), "node", "root", "rows", *apart.marks), "differences")
    found = _compared(rows, _pairs, apart, limit=limit, block=block)
    # Pairs that were compared as stars are not compared again.
    pairs = ws.save(found.distinct().join(stars, ["a", "b"], "left_anti"), "pairs")
    ws.free("several", "star-pairs", "groups", "grouped", "counted", "common", "apart", "weights", "differences")
    return linked.unionByName(sure).unionByName(_similar(pairs, sets, num, den))


def fold(prints: DataFrame, ws: Workspace, *own: Column) -> DataFrame:
    """(node, more, best: the row of the least id, rows, ...): the distinct sets of prints (id, th, node, more, row, ...)."""
    first = F.struct(F.col("id").isNull().alias("u"), "id", "th", "row")
    return ws.save(prints.groupBy("node", "more").agg(F.min(first).alias("best"), F.count("*").alias("rows"), *own), "nodes")


def sets_reader(docs: DataFrame, folded: DataFrame, ws: Workspace, *, id_col: str, text: str, words: int):
    """sets_of(pairs, name): the sets of the pairs' nodes, from the texts of one row of each. Only those texts are exchanged or written:
    before Python sees them, so that a join's sort and Arrow's buffers don't share a task's memory."""

    def sets_of(pairs: DataFrame, name: str) -> DataFrame:
        nodes = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
        asked = ws.save(folded.join(nodes, "node").select("node", "best.id", "best.th"), f"{name}-asked")
        texts = ws.save(matching(docs, asked, id_col=id_col, text=text), f"{name}-texts").dropDuplicates(["node"])
        sets = ws.save(texts.mapInArrow(partial(_sets, words), "node long, shingles array<long>"), f"{name}-sets")
        ws.free(f"{name}-asked", f"{name}-texts")
        return sets

    return sets_of


def keep_first(docs: DataFrame, prints: DataFrame, folded: DataFrame, links: DataFrame, ws: Workspace, *, id_col: str, text: str) -> DataFrame:
    """docs with the row of the smallest id of each component of the links between the nodes of prints (id, th, ...)."""
    roots = star_forest(links, ws)
    named = folded.join(roots.withColumnRenamed("a", "node"), "node", "left").select("best", F.coalesce("b", "node").alias("root"))
    # What stays is looked up by its own key: a join on the root would deal a whole group to one task.
    stays = named.groupBy("root").agg(F.min("best").alias("first")).select("first.id", "first.th")
    stays = stays.select(F.coalesce("id", F.lit(0)).alias("k0"), F.col("id").isNull().alias("k1"), F.col("th").alias("k2")).distinct().withColumn("stays", F.lit(True))
    keys = prints.groupBy("id", "th").agg(F.count("*").alias("rows"))
    keys = keys.withColumns({"k0": F.coalesce("id", F.lit(0)), "k1": F.col("id").isNull(), "k2": F.col("th")}).join(stays, ["k0", "k1", "k2"], "left")
    keys = keys.select("id", "th", F.col("stays").isNotNull().alias("keep"), "rows")
    kept = apply_keys(docs, keys, ws, id_col=id_col, text=text)
    ws.free_all_but("odd-keys")
    return kept


def drop_near_copies(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", words: int = 5, num: int = 4, den: int = 5, limit: int = 512, block: int = 1024) -> DataFrame:
    """docs, all columns, with one row of each group of near copies: the one with the smallest id.

    Groups are the components of the pairs whose sets of shingles of `words` words have a Jaccard similarity of at least num / den.
    Texts of fewer words are one shingle; null texts and texts without words are one group. Equal rows and rows with the same id
    are told apart by their text, then by number; a null id is the last choice. Empty table: empty result."""
    ws = Workspace(docs.sparkSession, "near-copies")
    ws.free()
    keyed = with_key(docs, id_col=id_col, text=text).select("_id", "_th", F.col(text).cast("string").alias("text"))
    levels = docs.sparkSession.sparkContext.broadcast(_levels(keyed.select("text"), words))
    prints = ws.save(keyed.mapInArrow(partial(_prefixes, levels, words, num, den), PRINTS).withColumn("row", F.monotonically_increasing_id()), "prints")
    folded = fold(prints, ws)
    several = folded.filter("rows > 1").select("node", "more", F.col("best.row").alias("one"))
    rows = prints.join(several, ["node", "more"], "left").filter("one is null or one = row").select("node", "n", F.posexplode("prefix").alias("pos", "shingle"))
    rows = rows.select(F.col("shingle").alias("key"), "node", "n", "pos").repartition(F.col("key")).sortWithinPartitions("key", "pos", "node")
    meeting = by_prefix(num, den)
    found = ws.save(rows.mapInArrow(met, meeting.schema), "met")
    prints = ws.save(prints.select("id", "th", "node", "more"), "rows")
    ws.free("prints")
    sets_of = sets_reader(docs, folded, ws, id_col=id_col, text=text, words=words)
    return keep_first(docs, prints, folded, links(sets_of, found, ws, meeting=meeting, num=num, den=den, limit=limit, block=block), ws, id_col=id_col, text=text)
