import random

from trimatch.llm.line_dedup import dedup_lines, op10_line_dedup


def brute(rows, least):
    """Delete every line of a run of at least `least` words that occurs before (order: id, then line), by comparing all runs."""
    docs = {}
    for i, t in rows:
        docs[i] = [(n, x) for n, x in enumerate((t or "").split("\n")) if x.split()]
    order = [(i, p) for i in sorted(docs) for p in range(len(docs[i]))]
    at = {k: n for n, k in enumerate(order)}
    out = {}
    for i, full in docs.items():
        drop = set()
        for p in range(len(full)):
            for j, q in order[: at[i, p]]:
                n = 0
                while p + n < len(full) and q + n < len(docs[j]) and full[p + n][1] == docs[j][q + n][1]:
                    n += 1
                if sum(len(x.split()) for _, x in full[p : p + n]) >= least:
                    drop |= set(range(p, p + n))
        raw = {n for n, p in enumerate(full) if n in drop}
        drop = {full[n][0] for n in raw} | {b for n in raw if n + 1 in raw for b in range(full[n][0], full[n + 1][0])}
        text = dict(rows)[i]
        out[i] = text if not drop else "\n".join(x for n, x in enumerate(text.split("\n")) if n not in drop)
    return out


def test_equals_brute_force_on_random_lines(spark):
    rng = random.Random(4)
    for least, lines in ((1, "ab"), (4, "abc"), (7, "abcd"), (12, "ab")):
        words = {x: " ".join([x] * rng.randint(1, 3)) for x in lines}
        rows = [(i, "\n".join(rng.choice(["", *words.values(), *words.values(), f"own{i}{rng.random()}"]) for _ in range(rng.randint(0, 25)))) for i in range(15)]
        rows += [(100, "\n".join(["a"] * 40)), (101, "x y z\n" * 6), (102, rows[3][1]), (103, "")]
        df = spark.createDataFrame([(i, t, "q", 1) for i, t in rows], "doc_id long, text string, sym string, pos int").repartition(4)
        assert {r.doc_id: r.text for r in dedup_lines(df, min_words=least).collect()} == brute(rows, least)


def test_planted_passages_and_defined_cases(spark):
    passage = "\n".join(" ".join(f"w{i}x{j}" for j in range(9)) for i in range(7))  # 63 words in 7 lines
    rows = [
        (1, f"one line\n{passage}\nend"), (2, f"{passage}"), (3, f"z\n\n{passage}\nother"), (4, None), (5, ""), (6, "short copy\nof two lines"), (7, "short copy\nof two lines"),
        (8, " ".join(["long"] * 30_000)), (9, " ".join(["long"] * 30_000)), (None, passage), (2, passage),
    ]
    got = {}
    for r in dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        got.setdefault(r.doc_id, []).append((r.text, r.removed_lines, r.removed_words))
    assert got[None] == [(passage, 0, 0)]
    assert got[1] == [("one line\nend", 7, 63)]
    assert got[2] == [("", 7, 63)] * 2
    assert got[3] == [("z\n\nother", 7, 63)]
    assert got[4] == [(None, 0, 0)] and got[5] == [("", 0, 0)]
    assert got[6] == got[7] == [("short copy\nof two lines", 0, 0)]
    assert got[8][0][1] == 0 and got[9] == [("", 1, 30_000)]


def test_empty_table(spark):
    assert dedup_lines(spark.createDataFrame([], "doc_id long, text string, removed_lines string")).count() == 0


def test_op10_deletes_single_repeated_lines(spark, tmp_path):
    line = "this short line of nine words stands here again"
    rows = [(i, f"own text {i}\n{line}\nyes {i}") for i in range(4)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {r.doc_id: (r.removed_lines, r.text) for r in op10_line_dedup(spark, str(tmp_path)).collect()}
    assert got == {0: (0, rows[0][1])} | {i: (1, f"own text {i}\nyes {i}") for i in (1, 2, 3)}
