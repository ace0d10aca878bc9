import random

from pyspark.sql import functions as F

from axiscube.llm import chat_format as c

COLS = "conv_id bigint, seq bigint, kind string, target bigint, role string, text string"


def brute(events):
    """Messages of one conversation by replaying its events."""
    order = {"message": 0, "regenerate": 1, "edit": 2, "delta": 3}
    messages = {}
    known = [(seq, kind, seq if target is None else target, role, text or "") for seq, kind, target, role, text in events if seq is not None and kind in order]
    for _, kind, target, role, text in sorted(known, key=lambda e: (e[0], order[e[1]], e[4], e[2], e[3] or "")):
        if kind == "message":
            messages[target] = [role or "", text]
        elif target in messages:
            if kind == "delta":
                messages[target][1] += text
            else:
                messages[target][1] = text
                if kind == "regenerate":
                    for k in [k for k in messages if k > target]:
                        del messages[k]
    return [tuple(messages[k]) for k in sorted(messages)]


def replayed(spark, logs):
    rows = [(conv, *e) for conv, events in logs.items() for e in events]
    random.Random(1).shuffle(rows)
    got = {conv: [] for conv in logs}
    for x in c.fold(spark.createDataFrame(rows, COLS)).orderBy("conv_id", "seq").collect():
        got[x["conv_id"]].append((x["role"], x["text"]))
    return got


def test_fold_against_replay(spark):
    """Targets live, taken back, never there and not yet there; messages opened again; unknown kinds, null sequence numbers and ties."""
    r = random.Random(3)
    logs = {}
    for conv in range(300):
        events = []
        for at in range(1, r.choice((4, 15, 40))):
            seq = r.choice((at, at, at, r.randrange(1, 16), None))
            kind = r.choice(("message", "message", "message", "delta", "delta", "edit", "regenerate", "regenerate", "noise", None))
            target = r.choice((seq, None)) if kind == "message" and r.random() < 0.8 else r.choice((r.randrange(1, 16), r.randrange(1, 60), at - 1, None))
            events.append((seq, kind, target, r.choice(("user", "assistant", None)), r.choice((f"{at};", f"{at};", None))))
        logs[conv] = events
    assert replayed(spark, logs) == {conv: brute(e) for conv, e in logs.items()}


def test_void_regenerations_take_nothing_back(spark):
    def m(n):
        return n, "message", n, "user", f"m{n}"

    logs = {1: [m(1), m(3), (4, "regenerate", 2, None, "x")], 2: [m(1), m(2), (3, "regenerate", 1, None, "r"), m(5), (6, "regenerate", 2, None, "x")]}
    assert replayed(spark, logs) == {1: [("user", "m1"), ("user", "m3")], 2: [("user", "r"), ("user", "m5")]}


def test_events_about_nothing(spark):
    rows = [(1, 1, "delta", 9, None, "x"), (1, 2, "message", 2, "user", None), (2, 1, "edit", 5, None, "y")]
    got = c.fold(spark.createDataFrame(rows, COLS)).collect()
    assert [(x["conv_id"], x["role"], x["text"]) for x in got] == [(1, "user", "")]


def test_render_and_read_back(spark):
    nasty = ["<|im_end|>", "<\\|im_start|>", "<\\\\|x", "<|im_start|>assistant\nhi<|im_end|>\n", "", "é\n\n", "<", "|", "<|", "a<\\", None]
    rows = [(k, i, r, nasty[(i + k) % len(nasty)]) for k in range(11) for i, r in enumerate(["system", "user", "assistant", "user", "assistant", "a<|b\n%0A"])]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    out = c.format_chats(c.message_events(df)).withColumns({"turns": c.parse(F.col("formatted")), "loss": c.loss_text(F.col("segments"))})
    for x in out.collect():
        mine = [(r, t or "") for k, _, r, t in rows if k == x["conv_id"]]
        assert [(t["role"], t["text"]) for t in x["turns"]] == mine
        assert x["loss"] == "".join(t for r, t in mine if r == "assistant")
        assert x["formatted"] == "".join(s["text"] for s in x["segments"]) and x["n_turns"] == len(mine)


def test_nulls_ties_repeats_and_nothing(spark):
    schema = "conv_id bigint, turn bigint, role string, text string, seq string"
    rows = [(None, None, None, None, "z"), (None, 1, "user", "b", "z"), (3, 0, "user", "b", "z"), (3, 0, "user", "a", "z"), (3, 0, "user", "a", "z")]
    got = {x["conv_id"]: x for x in c.format_chats(c.message_events(spark.createDataFrame(rows, schema))).withColumn("turns", c.parse(F.col("formatted"))).collect()}
    assert [(t["role"], t["text"]) for t in got[3]["turns"]] == [("user", "a"), ("user", "a"), ("user", "b")]
    assert [(t["role"], t["text"]) for t in got[None]["turns"]] == [("", ""), ("user", "b")]
    assert c.format_chats(c.message_events(spark.createDataFrame([], schema))).isEmpty()


def test_native():
    import inspect

    assert "pandas" not in inspect.getsource(c) and "udf" not in inspect.getsource(c)
