import hashlib

import pytest
from pyspark.sql import functions as F

from axiscube.llm.mixing import fill, mix, word_count


def water(children, budget):
    """children {name: (w, cap)}: shares by repeated rounds."""
    short = {}
    left = {k: (w, cap) for k, (w, cap) in children.items() if w > 0}
    order = sorted(left, key=lambda k: (left[k][1] * 1000 // left[k][0], k))
    for k in order:
        w, cap = left[k]
        if cap * sum(x for x, _ in left.values()) <= max(0, budget - sum(short.values())) * w:
            short[k] = cap
            del left[k]
        else:
            break
    rest, total = max(0, budget - sum(short.values())), sum(w for w, _ in left.values())
    out = dict.fromkeys(children, 0) | short | {k: rest * w // total for k, (w, _) in left.items()}
    spare = rest - sum(out[k] for k in left)
    for k in [k for k in order if k in left][:spare]:
        out[k] = min(out[k] + 1, children[k][1])
    return out


@pytest.mark.parametrize("budget", [0, 7, 100, 333, 10_000])
def test_fill(spark, budget):
    children = {"a": (1, 10), "b": (2, 500), "c": (3, 45), "d": (0, 99), "e": (1, 200)}
    df = spark.createDataFrame([("p", k, w, cap, budget) for k, (w, cap) in children.items()], "parent string, name string, w bigint, cap bigint, budget bigint")
    got = {r["name"]: r["share"] for r in fill(df, ["parent"], "name").collect()}
    assert got == water(children, budget)
    live = sum(cap for w, cap in children.values() if w)
    assert sum(got.values()) == min(budget, live)


def test_whole_tree_and_prefixes(make):
    texts = [" ".join(["w"] * (1 + i % 7)) for i in range(300)]
    docs = make(texts)
    weights = {"source": {"src0": 5, "src1": 1}}
    got = mix(docs, F.lit("all"), weights, target_tokens=900, max_epochs=2, seed=9).collect()
    sizes = {s: sum(1 + i % 7 for i in range(300) if i % 3 == int(s[-1])) for s in ("src0", "src1", "src2")}
    budget = water({s: (weights["source"].get(s, 1), 2 * n) for s, n in sizes.items()}, 900)
    taken = {s: sum(r["n_tokens"] * r["epochs"] + r["take_tokens"] for r in got if r["source"] == s) for s in sizes}
    assert taken == budget
    for s, n in sizes.items():
        epochs, rest = divmod(budget[s], n)
        mine = [i for i in range(300) if f"src{i % 3}" == s]
        order = sorted(mine, key=lambda i: (hashlib.md5(f"9:{epochs}:{i}".encode()).hexdigest(), i))
        want = {}
        for i in order:
            want[i] = max(0, min(rest, 1 + i % 7))
            rest -= want[i]
        by = {r["doc_id"]: r for r in got if r["source"] == s}
        for i in mine:
            if epochs or want[i]:
                assert (by[i]["epochs"], by[i]["take_tokens"]) == (epochs, want[i])
            else:
                assert i not in by


def test_shortage_goes_to_siblings_first(spark):
    rows = [(1, "x " * 10, "en", "s1"), (2, "x " * 1000, "en", "s2"), (3, "x " * 1000, "fr", "s3")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string")
    got = {r["source"]: r["take_tokens"] + r["epochs"] * r["n_tokens"] for r in mix(docs, F.lit("d"), target_tokens=1000, max_epochs=1).collect()}
    assert got == {"s1": 10, "s2": 490, "s3": 500}


def test_odd_rows(odd, empty):
    got = mix(odd, F.lit(None).cast("string"), max_epochs=3, target_share=2.0)
    assert set(got.columns) == set(odd.columns)
    rows = got.collect()
    assert sum(r["n_tokens"] * r["epochs"] + r["take_tokens"] for r in rows) > 0
    assert not [r for r in rows if r["doc_id"] in (1, 2, 3)]
    assert len([r for r in rows if r["doc_id"] == 5]) in (0, 1, 2)
    assert mix(empty, F.lit("d")).isEmpty()


def test_words(spark):
    df = spark.createDataFrame([("a  b\tc d\x0be",), ("",), (None,)], "t string")
    assert [r[0] for r in df.select(word_count(F.col("t"))).collect()] == [4, 0, 0]
