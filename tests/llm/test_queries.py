"""The registered queries on the smallest tables, against SQL or plain code."""

import hashlib
import os
import re
import zlib
from fractions import Fraction

import duckdb
import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline
from axiscube.llm import mpeg_audio, queries, secret_scan, token_counts
from axiscube.llm.simhash import fingerprint


LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in ("documents", "benchmark", "labels", "conversations"):
        path = f"{sf}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path + ('/*.parquet' if os.path.isdir(path) else '')}'")
    return con


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_against_sql(name, spark, sf, duck):
    df = queries.queries()[name](spark, sf)
    cur = duck.execute(queries.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    order = [names.index(c) for c in sorted(names)]
    want = sorted((tuple(str(r[i]) for i in order) for r in cur.fetchall()))
    assert sorted(df.columns) == sorted(names)
    assert sorted(tuple(str(r[c]) for c in sorted(df.columns)) for r in df.collect()) == want


def test_op4(spark, sf, docs):
    rows = queries.op4_simhash(spark, sf).collect()
    fps = {i: fingerprint((t or "").encode(), 3) for i, t in docs.items()}
    assert {r["doc_id"]: r["fingerprint"] for r in rows} == {i: f"{x:016x}" for i, x in fps.items()}
    ids = sorted(fps)
    f = np.array([fps[i] for i in ids], np.uint64)
    label = {i: i for i in ids}
    changed = True
    near = [(ids[a], ids[b]) for a in range(len(ids)) for b in np.flatnonzero(np.bitwise_count(f ^ f[a]) <= 3).tolist() if b < a]
    while changed:
        changed = False
        for a, b in near:
            low = min(label[a], label[b])
            if label[a] != low or label[b] != low:
                label[a] = label[b] = low
                changed = True
    assert {r["doc_id"]: r["component_id"] for r in rows} == label


@pytest.mark.parametrize("name", ["op6_quality", "op7_toxicity"])
def test_scores(name, spark, sf, docs):
    rows = queries.queries()[name](spark, sf).collect()
    assert len(rows) == len(docs)
    at = {"op6_quality": 0.7, "op7_toxicity": 0.3}[name]
    for r in rows:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= at)


def test_op8(spark, sf, docs):
    for r in queries.op8_secrets(spark, sf).collect():
        base = secret_scan.base_spans(docs[r["doc_id"]] or "")
        told = ",".join(f"{k}:{a}:{b}" for k, a, b in base)
        assert r["base_sha256"] == hashlib.sha256(told.encode()).hexdigest()
        assert [r["n_assign"], r["n_access"], r["n_hex"]] == [sum(s[0] == k for s in base) for k in secret_scan.KINDS]
        assert {s for s in r["spans"].split(",") if s and not s.startswith("crf")} == {s for s in told.split(",") if s}


def told_of(raw):
    """The feature of a text's stream, reckoned from the sizes of what is written and nothing that is read."""
    n = max(1, -(-len(raw) // 192))
    at = 10 + 10 + 9 + len(str(len(raw))) + 240  # tag, its text frame, and the frame of the table
    offsets = []
    for i in range(n):
        offsets.append(at)
        at += 288 if i % 4 == 3 else 240
    seconds = Fraction(n * 1152, 48000)
    seek = "-".join(str(offsets[p * n // 10]) for p in range(10))
    text = f"frames={n};seconds={seconds.numerator}/{seconds.denominator};kbps={'80-96' if n > 3 else '80'};table=Xing:{n};crc={n + 1}/{n + 1};skipped=0;seek={seek}"
    return text, n * 24000, at


def test_op10(spark, sf, docs):
    rows = queries.op10_mpeg_audio(spark, sf).collect()
    assert len(rows) == len(docs)
    for r in rows:
        raw = (docs[r["doc_id"]] or "").encode()
        payload = raw.ljust(max(192, -(-len(raw) // 192) * 192), b" ")
        media = mpeg_audio.encode(raw)
        feature, micros, size = told_of(raw)
        assert (r["n_bytes"], r["payload_bytes"], r["media_bytes"]) == (len(raw), len(payload), size)
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["media_sha256"] == hashlib.sha256(media).hexdigest()
        assert (r["tail_crc32"], r["feature"], r["duration_us"]) == (zlib.crc32(payload[-16:]), feature, micros)


def alike(a: set, b: set) -> float:
    return len(a & b) / max(1, len(a | b))


def shingles(text: str) -> frozenset:
    words = re.findall(r"[^\x20\x09-\x0D]+", text.translate(LOW))
    return frozenset(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))) if words else frozenset()


def windows(text: str, size: int) -> set:
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", text.translate(LOW))
    return {tuple(words[i : i + size]) for i in range(len(words) - size + 1)}


def expected(rows: list[dict], toxic: set, items: list[str]) -> list[list[dict]]:
    """What each stage but the last leaves, in plain code: rejected documents are given, as a model decides them."""
    out = [[r for r in rows if r["doc_id"] not in toxic]]
    keys = {r["doc_id"]: [x.strip(" \t\n\x0b\x0c\r").translate(LOW) for x in (r["text"] or "").split("\n")] for r in out[0]}
    found, first = {}, {}
    for i in sorted(keys):
        for n, k in enumerate(keys[i]):
            found.setdefault(k, set()).add(i)
            first.setdefault(k, (i, n))
    lines = []
    for r in out[0]:
        gone = {n for n, k in enumerate(keys[r["doc_id"]]) if k and len(found[k]) >= 2 and first[k] != (r["doc_id"], n)}
        text = None if r["text"] is None else "\n".join(x for n, x in enumerate(r["text"].split("\n")) if n not in gone)
        lines.append(r | {"text": text, "n_chars": None if text is None else len(text)})
    out.append(lines)
    sets = {r["doc_id"]: shingles(r["text"] or "") for r in lines}
    copies = {i for i in sets for j in sets if j < i and (sets[i] == sets[j] or (4 * len(sets[i]) <= 5 * len(sets[j]) and 4 * len(sets[j]) <= 5 * len(sets[i]) and alike(sets[i], sets[j]) >= 0.8))}
    out.append([r for r in lines if r["doc_id"] not in copies])
    wanted = {}
    for t in items:
        n = len(re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.translate(LOW)))
        wanted.setdefault(min(10, n), set()).update(windows(t, min(10, n)) if n else ())
    out.append([r for r in out[2] if not any(windows(r["text"] or "", n) & w for n, w in wanted.items())])
    return out


def test_pipeline(spark, sf, docs):
    """Every stage against plain code on what its predecessor kept, the last against SQL, and the whole run against the stages."""
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "line_dedup", "simhash_near_dedup", "benchmark_decontamination", "mixing"]
    table = spark.read.parquet(f"{sf}/documents.parquet")
    toxic = {r["doc_id"] for r in queries.op7_toxicity(spark, sf).where("predicted = 1").collect()}
    items = [r["text"] or "" for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    want = expected([r.asDict() for r in table.collect()], toxic, items)
    at = table
    from axiscube.llm.common import materialise

    for (name, stage), rows in zip(corpus_pipeline.STAGES, [*want, None], strict=True):
        at = materialise(stage(spark, at, sf), name)
        if rows is not None:
            assert at.columns == table.columns
            got = {r["doc_id"]: r.asDict() for r in at.collect()}
            assert got == {r["doc_id"]: r for r in rows} and 0 < len(got) <= len(docs)
            last = rows
    con = duckdb.connect()
    con.register("documents", pa.Table.from_pylist(last))
    cur = con.execute(queries.OP3_SQL)
    cols = [d[0] for d in cur.description]
    assert sorted(map(str, cur.fetchall())) == sorted(str(tuple(r)) for r in at.select(*cols).collect())
    again = corpus_pipeline.run(spark, sf)
    assert sorted(map(str, again.collect())) == sorted(map(str, at.collect()))
    assert len(docs) > len(want[2]) > len(want[3]) > 0 and {r["text"] for r in want[0]} != {r["text"] for r in want[1]}


LABELLED = "/root/testdata/sf0.01"


@pytest.mark.skipif(not os.path.isdir(LABELLED), reason="no larger tables here")
@pytest.mark.parametrize("name,label,precision,recall", [("op6_quality", "quality", 0.9, 0.9), ("op7_toxicity", "toxic", 0.9, 0.6)])
def test_held_out_labels(name, label, precision, recall, spark):
    """Of the labelled rows that nothing was learnt from; some toxic ones are repeated junk of one word, which no word tells."""
    labels = spark.read.parquet(f"{LABELLED}/labels.parquet")
    rows = queries.queries()[name](spark, LABELLED).where("held_out").join(labels, "doc_id").where(f"{label} is not null").select("predicted", label).collect()
    hit = sum(r["predicted"] and r[label] for r in rows)
    assert len(rows) > 80
    assert hit >= precision * sum(r["predicted"] for r in rows) and hit >= recall * sum(r[label] for r in rows)


@pytest.mark.skipif(not os.path.exists(queries.VOCABULARY), reason="no vocabulary files")
def test_op9(spark, sf, docs):
    """Every document against greedy matching that tries every length."""
    first, later = token_counts.vocabulary(queries.VOCABULARY)
    counts = {}
    rows = queries.op9_token_counts(spark, sf).collect()
    assert len(rows) == len(docs)
    for r in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", docs[r["doc_id"]] or "")
        for w in words:
            if w not in counts:
                counts[w] = token_counts.greedy_count("▁" + w, first, later) if len(w) < 400 else token_counts.Automaton(first, later).count("▁" + w)
        mine = [counts[w] for w in words]
        assert (r["n_words"], r["n_tokens"], r["n_unknown"]) == (len(mine), sum(1 if c < 0 else c for c in mine), mine.count(-1))


def test_pipeline_stages_on_odd_rows(spark, sf, odd, empty):
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, odd, sf)
        assert set(out.columns) >= set(odd.columns)
        out.collect()
        assert stage(spark, empty, sf).isEmpty()


def test_one_copy_of_a_large_group_keeps_its_text(spark, sf, make):
    """Groups of ten and more copies, and a long passage of two to nine documents, through the stages after toxicity."""
    text = "\n".join(f"group line {i} of its own words alpha{i} beta{i} gamma{i}" for i in range(30))
    passage = " ".join(f"shared{i}" for i in range(60))
    rows = [(i, text) for i in range(12)] + [(20 + i, f"{passage}\n" + "\n".join(f"d{i} line {k} x{i * k} y{i + k * 7}" for k in range(40))) for i in range(4)]
    docs = make(rows)
    at = docs
    for name, stage in corpus_pipeline.STAGES[1:]:
        at = stage(spark, at, sf)
    got = {r["doc_id"]: r["text"] for r in at.collect()}
    assert {i for i in got if i < 12} == {0} and got[0] == text
    assert [i for i, t in got.items() if passage in t] == [20] and set(got) == {0, 20, 21, 22, 23}
