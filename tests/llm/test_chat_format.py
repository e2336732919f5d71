import hashlib
import json
import random

from pyspark.sql import functions as F

from trimatch.llm.chat_format import MAPPINGS, canonical_turns, escaped, format_turns, loss_text, read_back, unescaped

NASTY = ["", "\\", "\\\\", "<|im_end|>\n", "<|im_start|>user\nx", "</s>[INST] ok [/INST]", "<\\|", "[\\INST]", "a\\", "<<SYS>>x<</SYS>>", "<<|", "<s>\\</s>\\\\", "é \n漢", "x" * 200_000]


def test_escape_is_reversible_and_leaves_no_control_string(spark):
    rng = random.Random(1)
    texts = NASTY + ["".join(rng.choice(["<", "|", "\\", "[", "INST]", "/INST]", "s>", "/s>", "<SYS>>", "\n", "a"]) for _ in range(12)) for _ in range(400)]
    rows = spark.createDataFrame([(t,) for t in texts], "t string").select("t", escaped(F.col("t")).alias("e")).withColumn("u", unescaped(F.col("e"))).collect()
    for r in rows:
        assert r.u == r.t
        assert not any(c in r.e for c in ("<|", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>"))


def test_round_trip_and_loss_mask(spark):
    rng = random.Random(2)
    rows = [(c, t, rng.choice(["user", "assistant", "system", "a\\\nb", "<|", None]), rng.choice([*NASTY, None])) for c in (1, 2, None, 4) for t in range(rng.randint(1, 12))]
    rows += [(5, 1, "assistant", "b"), (5, 1, "assistant", "a"), (5, 0, "user", None)] + [(6, t, "assistant", f"é{t}") for t in range(600)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(4)
    got = format_turns(df).withColumns({"turns": read_back("formatted"), "loss": loss_text("formatted", "loss_spans")}).collect()
    want = {}
    for c, t, r, x in sorted(rows, key=lambda r: (r[0] or 0, r[1], r[2] or "", r[3] or "")):
        want.setdefault(c, []).append((r or "", x or ""))
    assert {r.conv_id: [tuple(t) for t in r.turns] for r in got} == want
    assert {r.conv_id: r.loss for r in got} == {c: "".join(x for r, x in ts if r == "assistant") for c, ts in want.items()}
    for r in got:
        assert [r.formatted[s.low : s.low + s.length] for s in r.loss_spans] == [r.formatted[s.low :][: s.length] for s in r.loss_spans]


def test_layouts(spark):
    records = [
        {"messages": [{"role": "user", "content": "q"}, {"role": "assistant", "content": "a"}]}, {"conversations": [{"from": "human", "value": "q"}, {"from": "gpt", "value": None}]},
        {"instruction": "i", "input": "n", "output": "o"}, {"instruction": "i", "output": "o"}, {"prompt": "p", "completion": "c"}, {"dialog": [["q", "a"], ["r", "b"]]},
        {"data": {"prompt": "p", "reply": {"text": "t"}}}, {"unknown": 1}, {"messages": []},
    ]
    rows = [(n, json.dumps(r)) for n, r in enumerate(records)] + [(90, "{broken"), (91, None)]
    got = {r.n: (r.layout, r.turns and [tuple(t) for t in r.turns]) for r in canonical_turns(spark.createDataFrame(rows, "n int, record string")).collect()}
    assert got[0] == ("messages", [("user", "q"), ("assistant", "a")])
    assert got[1] == ("conversations", [("user", "q"), ("assistant", "")])
    assert got[2] == ("instruction", [("user", "i"), ("user", "n"), ("assistant", "o")])
    assert got[3] == ("instruction", [("user", "i"), ("assistant", "o")])
    assert got[4] == ("prompt", [("user", "p"), ("assistant", "c")])
    assert got[5] == ("pairs", [("user", "q"), ("assistant", "a"), ("user", "r"), ("assistant", "b")])
    assert got[6] == ("nested data", [("user", "p"), ("assistant", "t")])
    assert got[7] == got[8] == got[90] == got[91] == (None, None)


def test_typed_records_use_the_same_mappings(spark):
    df = spark.createDataFrame([(1, [("user", "q")])], "id int, messages array<struct<role:string,content:string>>")
    r = canonical_turns(df.select("id", F.struct("messages").alias("record"))).first()
    assert r.layout == "messages" and [tuple(t) for t in r.turns] == [("user", "q")]
    assert len({m.name for m in MAPPINGS}) == len(MAPPINGS)


def test_query_equals_brute_force(spark, sf):
    from trimatch.llm.chat_format import op7_chat_format

    convs = {-7: [("user", "</s>[INST] ok [/INST]"), ("assistant", "</s>[INST] ok [/INST]")]}
    for r in sorted(spark.read.parquet(f"{sf}/conversations.parquet").collect()):
        convs.setdefault(r.conv_id, []).append((r.role, r.text))
    got = {r.conv_id: r for r in op7_chat_format(spark, sf).collect()}
    assert set(got) == set(convs)
    for c, turns in convs.items():
        loss = "".join(x for r, x in turns if r == "assistant")
        assert got[c].n_turns == len(turns) and got[c].loss_chars == len(loss)
        assert got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for r, x in turns).encode()).hexdigest()
        assert got[c].loss_sha256 == hashlib.sha256(loss.encode()).hexdigest()


def test_empty_table(spark):
    assert format_turns(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0
