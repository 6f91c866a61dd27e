import hashlib

from boundsketch.llm import chat

SCHEMA = "conv_id long, turn long, role string, text string, formatted string, parts string, turns string"


def frame(spark, rows):
    return spark.createDataFrame([(*r, "x", "y", "z") for r in rows], SCHEMA)


ROWS = [
    (1, 0, "system", "be <turn user> kind"),
    (1, 1, "user", "a\\b </turn> \\/ <\\turn"),
    (1, 2, "assistant", "one </turn>\n<turn assistant>two"),
    (1, 3, "user", None),
    (1, 4, "assistant", "é😀"),
    (1, 5, "user", "tail"),
    (2, 0, "user", "nothing to learn"),
    (3, 0, None, ""),
    (3, 0, None, ""),
    (None, 1, "assistant", "no id"),
    (4, None, "assistant", "no turn"),
    (5, 0, "we\\gird>\n", "role with signs"),
    (6, 0, "assistant", "x" * 300_000),
    (7, 0, "r\\g>" * 60_000, "a long role"),
    (7, 1, "\\" * 99_999 + ">", "backslashes"),
    (8, 0, "<>\\><\\g<\\>g</turn <turn>", "signs side by side"),
]


def expected(rows):
    out = {}
    for r in rows:
        out.setdefault(r[0], []).append((-1 if r[1] is None else r[1], r[2] or "", r[3] or ""))
    for conv, turns in out.items():
        turns.sort()
        told = "".join(f"{r}\n{t}\n" for _, r, t in turns)
        loss = "".join(t for _, r, t in turns if r == "assistant")
        yield conv, len(turns), hashlib.sha256(told.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest()


def test_round_trip_and_mask(spark):
    got = chat.read_back(chat.expand(frame(spark, ROWS))).collect()
    assert sorted(map(repr, expected(ROWS))) == sorted(repr(tuple(r)[:5]) for r in got)


def test_each_reply_is_one_example(spark):
    examples = chat.expand(frame(spark, ROWS)).filter("conv_id = 1").orderBy("example").collect()
    assert [(e["n_context"], e["is_target"]) for e in examples] == [(2, True), (4, True), (6, False)]
    assert examples[1]["formatted"].startswith(examples[0]["formatted"])
    assert examples[1]["formatted"][examples[1]["mask_start"] :][: examples[1]["mask_chars"]] == "é😀"


def test_empty_table(spark):
    assert chat.read_back(chat.expand(frame(spark, []))).count() == 0
