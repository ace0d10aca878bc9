from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from axiscube.llm.line_dedup import _Confirmed, digest, drop_repeated_lines, repeated_keys

TEXTS = [
    "Shared line\nonly here 1\n  SHARED LINE ",
    "shared line\nonly here 2",
    "two of us\nx1\n\n",
    "Two of us\t\nx2",
    "É shared\né shared",
    "",
    "x1",
]


def brute(texts, least, keep):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    lines = [[x.strip(" \t\n\x0b\x0c\r").translate(low) for x in (t or "").split("\n")] for t in texts]
    docs, first = defaultdict(set), {}
    for i, ls in enumerate(lines):
        for n, k in enumerate(ls):
            docs[k].add(i)
            first.setdefault(k, (i, n))
    out = []
    for i, (t, ls) in enumerate(zip(texts, lines, strict=True)):
        gone = [n for n, k in enumerate(ls) if k and len(docs[k]) >= least and not (keep == "first" and first[k] == (i, n))]
        out.append(("\n".join(x for n, x in enumerate((t or "").split("\n")) if n not in gone), len(ls), len(gone)))
    return out


@pytest.mark.parametrize("keep", ["none", "first"])
@pytest.mark.parametrize("least", [2, 3])
@pytest.mark.parametrize("limit", [1 << 20, 0])
@pytest.mark.parametrize("filter_bits", [1 << 28, 16])
def test_against_brute_force(make, keep, least, limit, filter_bits):
    texts = TEXTS * (1 if least == 2 else 2)
    got = drop_repeated_lines(make(texts), least, keep, broadcast_bytes=limit, max_filter_bits=filter_bits).orderBy("doc_id").collect()
    assert [(r["text"], r["n_lines"], r["n_dropped"]) for r in got] == brute(texts, least, keep)


def test_shards_and_one_filter_agree(make):
    texts = [f"line {i % 40}\nown {i}\nline {i % 40}" for i in range(200)]
    a = repeated_keys(make(texts), 3).collect()
    b = repeated_keys(make(texts).repartition(7), 3, max_filter_bits=1 << 9).collect()
    want = {(digest(f"line {i}".encode()), 5, i, 0) for i in range(40)}
    for rows in (a, b):
        assert {(bytes(r["digest"]), r["n_docs"], r["first_id"], r["first_line"]) for r in rows} == want


def test_digests_that_share_their_first_half():
    import pyarrow as pa

    digests = [bytes(8) + bytes([k]) * 8 for k in range(3)] + [b"\xff" * 16]
    held = _Confirmed(pa.table({"digest": digests, "first_id": [5, 6, 7, 8], "first_line": [0, 1, 2, 3]}))
    at = held.find([digests[2], bytes(8) + b"\x09" * 8, digests[0], digests[3], b"\x01" * 16])
    assert [held.first_id[i].as_py() if i >= 0 else None for i in at.tolist()] == [7, None, 5, 8, None]
    assert _Confirmed(pa.table({"digest": pa.array([], pa.binary()), "first_id": pa.array([], pa.int64()), "first_line": pa.array([], pa.int64())})).find(digests).tolist() == [-1] * 4


def test_length_of_keys(make):
    got = drop_repeated_lines(make(["éé\nab", "éé\nab", "abc"]), 2, "none", min_chars=3).collect()
    assert all(r["n_dropped"] == 0 for r in got)


def test_odd_rows(odd, empty):
    got = drop_repeated_lines(odd, 2, "none")
    assert got.columns == odd.columns and got.count() == odd.count()
    rows = {(r["doc_id"], r["n_chars"]): r for r in got.collect()}
    assert rows[1, 0]["text"] is None and (rows[1, 0]["n_lines"], rows[1, 0]["n_dropped"]) == (1, 0)
    assert rows[5, 7]["text"] == "" and rows[5, 7]["n_dropped"] == 1
    for limit in (1 << 20, 0):
        assert drop_repeated_lines(empty, broadcast_bytes=limit).isEmpty()
    join = drop_repeated_lines(odd, 2, "first", broadcast_bytes=0)
    assert join.count() == odd.count() and join.agg(F.sum("n_dropped")).first()[0] == drop_repeated_lines(odd, 2, "first").agg(F.sum("n_dropped")).first()[0]
