import random
import re

import pytest

from axiscube.llm.decontaminate import drop_contaminated, find, find_matches, make_block

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(t):
    return WORD.findall((t or "").translate(LOW))


def brute(text, items, window):
    w, hit, found = words(text), set(), []
    for item, t in items:
        b = words(t)
        n = min(window, len(b))
        some = False
        for i in range(len(b) - n + 1 if b else 0):
            for j in range(len(w) - n + 1):
                if w[j : j + n] == b[i : i + n]:
                    hit |= set(range(j, j + n))
                    some = True
        if some:
            found.append(item)
    return len(w), len(hit), sorted(found)


@pytest.fixture(scope="module")
def case(make, spark):
    r = random.Random(8)
    vocabulary = ["the", "of", "Ünder", "x1", "cat", "dog"]
    items = [(k, " ".join(r.choice(vocabulary) for _ in range(n))) for k, n in enumerate((30, 12, 10, 9, 3, 1, 0, 40, 18))]
    items.append((99, "zzz yyy"))
    texts = [" ".join(r.choice([*vocabulary, "Rare", "-"]) for _ in range(120)) for _ in range(25)]
    for k, t in items:
        b = t.split()
        texts.append("start, " + ". ".join(b).upper() + " end")
        texts.append(" ".join(b[3:]) + " " + " ".join(b[:7]))
    texts += ["", None, "zzz", "zzz yyy zzz yyy"]
    bench = spark.createDataFrame([*items, (7, items[7][1]), (55, None)], "item_id bigint, text string")
    return texts, items, make(texts), bench


@pytest.mark.parametrize("window,block", [(10, 1 << 20), (10, 100), (4, 1 << 20), (20, 1 << 20)])
def test_against_brute_force(case, window, block):
    texts, items, docs, bench = case
    for r in find_matches(docs, bench, window, block_bytes=block).collect():
        assert (r["n_words"], r["n_hit"], sorted(r["items"])) == brute(texts[r["doc_id"]], items, window)


def test_spans_and_longest_matches(make, spark):
    item = "a1 b2 c3 d4 e5 f6 g7 h8"
    bench = spark.createDataFrame([("q", item)], "item_id string, text string")
    docs = make(["zero " + item + " tail", "x b2 c3 d4 e5 y", "b2 c3 d4"])
    got = {r["doc_id"]: r for r in find_matches(docs, bench, 4).collect()}
    m = got[0]["matches"]
    assert [(x["item_id"], x["start"], x["end"], x["item_start"], x["longest"]) for x in m] == [("q", 1, 9, 0, 8)]
    m = got[1]["matches"]
    assert [(x["start"], x["end"], x["item_start"], x["longest"]) for x in m] == [(1, 5, 1, 4)]
    assert got[2]["n_hit"] == 0
    assert [r["doc_id"] for r in drop_contaminated(docs, bench, window=4).collect()] == [2]


def test_odd_rows(odd, empty, spark):
    bench = spark.createDataFrame([(1, "a b c d"), (None, "null byte"), (3, None), (4, "...")], "item_id bigint, text string")
    rows = find_matches(odd, bench, 10).collect()
    assert len(rows) == odd.count()
    by = {(r["doc_id"], r["n_chars"]): r for r in rows}
    assert by[5, 7]["items"] == [1] and by[7, 9]["items"] == [None] and by[1, 0]["n_words"] == 0 and by[4, 150_000]["n_words"] == 30_000
    assert drop_contaminated(odd, bench).columns == odd.columns
    assert find_matches(odd, bench.limit(0)).where("n_hit > 0").isEmpty()
    assert find_matches(empty, bench).isEmpty()


def common(a, b):
    n = 0
    while n < len(a) and n < len(b) and a[n] == b[n]:
        n += 1
    return n


def test_every_suffix_against_brute_force():
    """Order of the array, the longest match of every benchmark suffix, and the longest match at every hit window, on repetitive random texts."""
    r = random.Random(1)
    for _ in range(120):
        v = r.choice((2, 3, 6))
        items = [(k, " ".join(f"w{r.randrange(v)}" for _ in range(r.choice((0, 1, 3, 10, 25, 60)))).encode()) for k in range(r.randrange(6))]
        docs = [[b"w%d" % r.randrange(v + 1) for _ in range(r.choice((0, 1, 5, 40, 100)))] for _ in range(r.randrange(5))]
        block = make_block(items, r.choice((2, 5, 10, 20)))
        shard, found = find(docs, block)
        told = {i: w for w, i in block.vocabulary.items()}
        flat = [w for d in docs for w in [*d, None]]

        def suffix(p):
            out = []
            while flat[p] in block.vocabulary:
                out.append(flat[p])
                p += 1
            return out

        own = [[told[t] for t in block.tokens[b : b + n].tolist()] for b, n in enumerate(block.left.tolist())]
        most = max(map(len, own), default=0)
        array = [suffix(p) for p in shard.places.tolist()]
        ranked = [[block.vocabulary[w] for w in x[:most]] for x in array]
        assert ranked == sorted(ranked) and len(array) == sum(w in block.vocabulary for w in flat)
        assert found.longest.tolist() == [max((common(x, y) for y in array), default=0) for x in own]
        for p, n, src in zip(found.places.tolist(), found.best.tolist(), found.source.tolist(), strict=True):
            x = suffix(p)
            assert n == max(common(x, y) for y in own) == common(x, own[src])


def test_repetitive_texts_cost_no_more():
    import time

    began = time.perf_counter()
    for item, text in ((b"x " * 300, [b"x"] * 20_000), (b"x y " * 400, [b"x", b"y"] * 60_000)):
        block = make_block([(k, item) for k in range(20)], 10)
        shard, found = find([text, text[1:]], block)
        assert found.hit.sum() == 2 * len(text) - 1 and found.pairs.shape == (2, 40) and found.best.max() == len(item.split())
    assert time.perf_counter() - began < 20


def test_more_blocks_than_are_held_at_once(make, spark):
    items = [(k, " ".join(f"i{k}w{j}" for j in range(12))) for k in range(25)]
    docs = make([f"{items[k][1]} and {items[(k + 9) % 25][1]}" for k in range(25)])
    bench = spark.createDataFrame(items, "item_id int, text string")
    for r in find_matches(docs, bench, 10, block_bytes=1).collect():
        k = r["doc_id"]
        assert (r["n_words"], r["n_hit"], sorted(r["items"])) == (25, 24, sorted({k, (k + 9) % 25}))
        assert [(m["item_id"], m["start"], m["end"], m["longest"], m["at"], m["item_start"]) for m in r["matches"]] == [(k, 0, 12, 12, 0, 0), ((k + 9) % 25, 13, 25, 12, 13, 0)]
