import random

import numpy as np
import pytest
import xxhash

from axiscube.llm import simhash as s
from axiscube.llm.components import connected_components, forest


def plain(text, k):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    import re

    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(low))
    if not w:
        return 0
    sh = [" ".join(w[i : i + k]) for i in range(len(w) - k + 1)] or [" ".join(w)]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def classes(fps, radius):
    at = list(range(len(fps)))

    def root(i):
        while at[i] != i:
            i = at[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if bin(fps[i] ^ fps[j]).count("1") <= radius:
                a, b = sorted((root(i), root(j)))
                at[b] = a
    return [root(i) for i in range(len(fps))]


def test_fingerprints():
    for text in ("", None, "One", "a b", "a b c", "A b C d e f g a b c", "é x y\x0bz " * 50):
        raw = None if text is None else text.encode()
        assert s.fingerprint(raw, 3) == s.fingerprint(raw, 3, chunk=2) == plain(text, 3)


@pytest.mark.parametrize("radius,segments", [(3, 2), (3, 4), (1, 2), (5, 2), (0, 1)])
def test_links_connect_what_brute_force_connects(spark, radius, segments):
    r = random.Random(radius)
    seeds = [r.getrandbits(64) for _ in range(12)]
    fps = list({x ^ sum(1 << b for b in r.sample(range(64), r.randrange(6))) for x in seeds for _ in range(25)})
    df = spark.createDataFrame([(int(np.uint64(x).astype(np.int64)),) for x in fps], "fp bigint").repartition(3)
    links = connected_components(s.near_links(df, radius, segments)).collect()
    comp = {x["node"]: x["component"] for x in links}
    signed = [int(np.uint64(x).astype(np.int64)) for x in fps]
    want = classes(fps, radius)
    mine = [comp.get(x, x) for x in signed]
    assert len(set(zip(want, mine, strict=True))) == len(set(want)) == len(set(mine))


def test_dense_runs_are_indexed_again():
    """A run of thousands that share a segment: the same components as all pairs, without all pairs."""
    r = np.random.default_rng(1)
    base = np.uint64(0x1234567800000000)
    low = np.unique(r.integers(0, 1 << 20, 3000).astype(np.uint64))
    members = np.sort((base | low).view(np.int64))
    edges = s._Edges()
    s.edges_in(edges, members, members, 3, 0, 64)
    edges.contract()
    a, b = np.concatenate(edges.parts, axis=1)
    x = members[:, None] ^ members[None, :]
    i, j = np.nonzero((np.bitwise_count(x.view(np.uint64)) <= 3) & (x != 0))
    want = forest(members[i], members[j])
    assert {tuple(p) for p in np.stack([a, b]).T.tolist()} == {tuple(p) for p in want.T.tolist()}


def test_components(spark):
    r = random.Random(4)
    chain = [(i, i + 1) for i in range(0, 60)]
    links = chain + [(r.randrange(100, 400), r.randrange(100, 400)) for _ in range(180)] + [(500, 500), (7, 3)]
    df = spark.createDataFrame(links, "a bigint, b bigint")
    got = {x["node"]: x["component"] for x in connected_components(df).collect()}
    at = {}
    for a, b in links:
        if a != b:
            group = at.get(a, {a}) | at.get(b, {b})
            for x in group:
                at[x] = group
    assert got == {x: min(g) for x, g in at.items()}
    assert connected_components(df.limit(0)).isEmpty()


def test_documents(make, spark):
    r = random.Random(2)
    words = [f"w{i}" for i in range(500)]
    texts = []
    for _ in range(20):
        t = [r.choice(words) for _ in range(400)]
        texts += [" ".join(t), " ".join(t).upper().replace("W", "w"), " ".join([*t[:200], "changed", *t[201:]])]
    texts += ["", None, "short", "Short", "other"]
    got = s.near_duplicate_classes(make(texts), shingle=3).orderBy("doc_id").collect()
    fps = [plain(t, 3) for t in texts]
    assert [x["fingerprint"] % (1 << 64) for x in got] == fps
    assert [x["component_id"] for x in got] == classes(fps, 3)
    kept = sorted(x["doc_id"] for x in s.keep_one_of_each(make(texts), shingle=3).collect())
    assert kept == sorted(set(classes(fps, 3)))


def test_odd_rows(odd, empty):
    got = s.near_duplicate_classes(odd, shingle=3)
    assert got.count() == odd.count()
    rows = {(x["doc_id"], x["component_id"]) for x in got.collect()}
    assert {(1, 1), (2, 1), (3, 1), (5, 5), (None, 5)} <= rows
    kept = s.keep_one_of_each(odd, shingle=3)
    assert kept.columns == odd.columns
    ids = sorted(x["doc_id"] for x in kept.select("doc_id").where("doc_id is not null").collect())
    assert ids == [1, 4, 5, 6, 7]
    assert s.near_duplicate_classes(empty).isEmpty() and s.keep_one_of_each(empty).isEmpty()


def test_near_copies_are_caught_and_others_left(make):
    r = random.Random(5)
    words = [f"w{i}" for i in range(3000)]
    texts, groups = [], []
    for g in range(40):
        t = [r.choice(words) for _ in range(r.choice([60, 200, 600]))]
        for edits in (0, 0, 1, 1, max(1, len(t) // 200)):
            u = list(t)
            for _ in range(edits):
                u[r.randrange(len(u))] = r.choice(words)
            texts.append(" ".join(u))
            groups.append(g)
        texts.append(" ".join(t[: len(t) // 2] + [r.choice(words) for _ in range(len(t) // 2)]))  # half of it is new
        groups.append(1000 + g)
    rows = s.near_copies(make(texts)).collect()

    def jaccard(a, b):
        x, y = ({tuple(t.split()[i : i + 5]) for i in range(len(t.split()) - 4)} for t in (texts[a], texts[b]))
        return len(x & y) / len(x | y)

    for x in rows:
        assert x["kept_id"] < x["doc_id"] and abs(jaccard(x["doc_id"], x["kept_id"]) - x["similarity"]) < 0.15
    kept = {x["doc_id"] for x in s.drop_near_copies(make(texts)).collect()}
    assert {i for i, g in enumerate(groups) if g >= 1000} <= kept
    for g in range(40):
        mine = [i for i, x in enumerate(groups) if x == g]
        sure = [i for i in mine[1:] if jaccard(i, mine[0]) >= 0.9]
        assert mine[0] in kept and sum(i in kept for i in sure) <= 0.1 * len(sure) + 0.5


def test_near_copies_of_odd_rows(odd, empty):
    kept = s.drop_near_copies(odd)
    assert kept.columns == odd.columns
    ids = [x["doc_id"] for x in kept.collect()]
    assert sorted(i for i in ids if i is not None) == [1, 4, 5, 6, 7] and ids.count(None) == 1
    assert s.drop_near_copies(empty).isEmpty()


def jaccards(texts, k=5):
    sets = [{tuple(t.split()[i : i + k]) for i in range(max(1, len(t.split()) - k + 1))} for t in texts]
    return {(i, j): len(a & b) / len(a | b) for i, a in enumerate(sets) for j, b in enumerate(sets[:i])}


def test_all_families_of_a_linked_class_are_compared(make):
    """Long texts of one vocabulary are one class of fingerprints; each family in it still falls to its first, leaders and those alone in a group included."""
    r = random.Random(8)
    words, texts = [f"w{i}" for i in range(40)], []
    for _ in range(30):
        t = [r.choice(words) for _ in range(600)]
        u = list(t)
        for i in range(0, 600, 600 // 9):
            u[i] = r.choice(words)
        texts += [" ".join(t), " ".join(u)]
    r.shuffle(texts)
    near = {i for (i, j), x in jaccards(texts).items() if x >= 0.8}
    assert len(near) >= 25
    assert {x["doc_id"] for x in s.near_copies(make(texts)).collect()} == near


def test_pairs_from_08_are_all_caught(make):
    """Scattered and block edits from 0.75 to 0.95: exactly those of 0.8 or more fall."""
    r = random.Random(9)
    words, texts = [f"w{i}" for i in range(5000)], []
    for g in range(60):
        n = r.choice([60, 300, 900])
        t = [r.choice(words) for _ in range(n)]
        u = list(t)
        if g % 2:
            u += [r.choice(words) for _ in range(int(n * r.uniform(0.1, 0.3)))]
        else:
            for i in r.sample(range(n), max(1, int(n * r.uniform(0.01, 0.03)))):
                u[i] = r.choice(words)
        texts += [" ".join(t), " ".join(u)]
    all_pairs = jaccards(texts)
    assert sum(0.8 <= x < 0.9 for x in all_pairs.values()) >= 20
    rows = s.near_copies(make(texts)).collect()
    assert {x["doc_id"] for x in rows} == {i for (i, j), x in all_pairs.items() if x >= 0.8}


def test_similarity_of_long_texts_is_exact(make):
    """Texts of far over 256 shingles just below and at the bound: decided on the complete sets."""
    r = random.Random(10)
    texts = []
    for g, new in enumerate([240, 245, 249, 250, 251, 255, 260] * 3):
        t = [f"g{g}x{r.randrange(10**9)}" for _ in range(1004)]
        texts += [" ".join(t), " ".join([*t, *(f"n{g}y{i}" for i in range(new))])]
    want = {i: x for (i, j), x in jaccards(texts).items() if x >= 0.8}
    assert {x["doc_id"]: x["similarity"] for x in s.near_copies(make(texts)).collect()} == want and len(want) == 12
