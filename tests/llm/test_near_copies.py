import random

from trimatch.llm.near_copies import drop_near_copies


def shingles(t):
    w = (t or "").encode().lower().split()
    return {b" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    """One row of each component of pairs of J >= 0.8: the one with the smallest id, a null id last."""
    sets = [shingles(t) for _, t in rows]
    root = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j in range(i):
            if a == sets[j] or 5 * len(a & sets[j]) >= 4 * len(a | sets[j]):
                x, y = root[i], root[j]
                root = [min(x, y) if r in (x, y) else r for r in root]
    groups = {}
    for (i, t), r in zip(rows, root, strict=True):
        groups.setdefault(r, []).append((i is None, i or 0, t))
    return sorted(min(g, key=lambda x: x[:2]) for g in groups.values())


def test_all_pairs_and_only_those_of_the_given_similarity(spark):
    rng = random.Random(5)
    word = lambda: f"w{rng.randrange(5000)}"
    rows, common = [], [word() for _ in range(30)]
    for n in (6, 20, 25, 30, 60, 150, 400):
        for _ in range(6):
            base = [word() for _ in range(n)]
            for copy in range(6):
                w = list(base)
                for _ in range(copy * n // 100 + (copy > 0)):
                    w[rng.randrange(n)] = word()
                rows.append((len(rows), " ".join(w + common * (copy % 2))))
    rows += [(9000, None), (9001, ""), (9002, "one two"), (9003, "ONE  two")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute(rows)
    for limits in ({}, {"limit": 2, "block": 4}):
        got = sorted((r.doc_id is None, r.doc_id or 0, r.text) for r in drop_near_copies(df, **limits).collect())
        assert [x[1] for x in got] == [x[1] for x in want]
    assert len(want) < len(rows)
    assert drop_near_copies(df.limit(0)).count() == 0


def test_null_and_repeated_ids_are_told_apart_by_their_text(spark):
    a, b = " ".join(f"a{i}" for i in range(40)), " ".join(f"b{i}" for i in range(40))
    near = a + " a40"
    rows = [(None, near), (5, a), (5, b), (5, b), (None, b + " b40"), (None, "only here"), (None, "nor is this one"), (7, None), (6, " "), (None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r.doc_id is None, r.doc_id or 0, r.text) for r in drop_near_copies(df).collect())
    assert got == [(False, 5, a), (False, 5, b), (False, 6, " "), (True, 0, "nor is this one"), (True, 0, "only here")]
