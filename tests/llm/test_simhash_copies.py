import random

import corpus_pipeline

from trimatch.llm import simhash_copies
from trimatch.llm.simhash_copies import drop_near_copies, word_prints
from trimatch.plans.storage import Workspace


def shingles(t):
    w = (t or "").encode().lower().split()
    return {b" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def texts():
    rng = random.Random(5)
    word = lambda: f"word{rng.randrange(5000)}"
    rows = []
    for n in (6, 20, 60, 150, 400):
        for _ in range(5):
            base = [word() for _ in range(n)]
            for copy in range(8):
                w = list(base)
                for _ in range(copy * n // 150):
                    w[rng.randrange(n)] = word()
                rows.append((len(rows), " ".join(w[::-1] if copy == 7 else w)))
    return rows + [(9000, None), (9001, ""), (9002, "one two"), (9003, "ONE  two")]


def test_groups_are_the_components_of_the_checked_links(spark):
    rows = texts()
    sets, prints = [shingles(t) for _, t in rows], [word_prints(t).view("uint64").tolist() for _, t in rows]
    root, links, beyond = list(range(len(rows))), 0, 0
    for i, a in enumerate(sets):
        for j in range(i):
            near = min((x ^ y).bit_count() for x, y in zip(prints[i], prints[j], strict=True)) <= 4
            beyond += near and 5 * len(a & sets[j]) < 4 * len(a | sets[j])
            if a == sets[j] or near and 5 * len(a & sets[j]) >= 4 * len(a | sets[j]):
                links += 1
                x, y = root[i], root[j]
                root = [min(x, y) if r in (x, y) else r for r in root]
    want = sorted(rows[i][0] for i in set(root))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert links > 50 and beyond > 10
    for limits in ({}, {"limit": 2, "block": 4}):
        assert sorted(r.doc_id for r in drop_near_copies(df, **limits).collect()) == want
    assert drop_near_copies(df.limit(0)).count() == 0


def test_null_and_repeated_ids_are_told_apart_by_their_text(spark):
    a, b = " ".join(f"alpha{i}" for i in range(90)), " ".join(f"betas{i}" for i in range(90))
    rows = [(None, a + " alpha"), (5, a), (5, b), (5, b), (None, "only here"), (7, None), (6, " "), (None, None)]
    got = sorted((r.doc_id is None, r.doc_id or 0, r.text) for r in drop_near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == [(False, 5, a), (False, 5, b), (False, 6, " "), (True, 0, "only here")]


def test_the_pairs_of_a_large_group_grow_with_its_links(spark, monkeypatch):
    """200 texts with equal fingerprints, few of them similar enough: all of their pairs used to be compared."""
    rng = random.Random(11)
    base = [f"word{i}" if i % 2 else f"w{i}" for i in range(160)]

    def edited(w, count):  # short words don't enter the fingerprints
        w = list(w)
        for i in rng.sample(range(0, len(w), 2), count):
            w[i] = f"{rng.randrange(36**3):x}"[:4]
        return w

    copies = [edited(base, rng.randrange(2, 9)) for _ in range(150)]
    rows = [(i, " ".join(w)) for i, w in enumerate(copies + [edited(w, 2) for w in copies[:50]])]
    assert len({word_prints(t).tobytes() for _, t in rows}) == 1
    sets = [shingles(t) for _, t in rows]
    links = [(i, j) for i in range(200) for j in range(i) if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])]
    root = list(range(200))
    for i, j in links:
        x, y = root[i], root[j]
        root = [min(x, y) if r in (x, y) else r for r in root]
    made = {}
    save = Workspace.save

    def counted(ws, df, name):
        made[name] = (out := save(ws, df, name)).count()
        return out

    monkeypatch.setattr(Workspace, "save", counted)
    got = drop_near_copies(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(r.doc_id for r in got.collect()) == sorted(set(root)) and 20 < len(set(root)) < 180
    assert made["pairs"] <= 2 * len(rows)


def test_the_pipeline_finds_near_copies_by_fingerprint(spark, monkeypatch):
    seen = []
    real = simhash_copies.links
    monkeypatch.setattr(simhash_copies, "links", lambda *a, **b: seen.append(dict(b["meeting"].marks)) or real(*a, **b))
    corpus_pipeline.one_of_near_copies(spark, spark.createDataFrame([(1, "a b c"), (2, "a b c")], "doc_id long, text string"), "")
    assert seen == [{"fp": "long"}]
