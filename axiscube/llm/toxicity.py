"""Toxic spans by a two-tag conditional random field, and scores of whole documents from its marginals.

Labels are of documents; the tokens' labels for training are those words of toxic documents whose form or
beginning is far more frequent there than in other documents, copies left out. Forward-backward marginals of all tokens give a document's
expected number and share of toxic words; a logistic curve fitted on labelled documents turns them into a score.
"""

from __future__ import annotations

import re
from collections import Counter
from functools import partial
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from . import crf
from .common import WORD_BYTES, labelled_sample, map_columns, texts_of
from .models import fit_in_task, fit_logistic, hash_order, logistic

DIMS = 1 << 18
_WORD = re.compile(rb"[^ ]+")


_KIND = {k: crc32(k) for k in (b"w", b"p", b"s", b"b", b"a")}


def _h(kind: bytes, x: bytes) -> int:
    return crc32(kind + x) & (DIMS - 1)


def stems(word: bytes) -> list[bytes]:
    """Beginnings of 4 to 7 characters."""
    if word.isascii():
        return [word[:n] for n in range(4, min(8, len(word)))]
    w = word.decode("utf-8", "replace")
    return [w[:n].encode() for n in range(4, min(8, len(w)))]


def features(word: bytes) -> tuple[list[int], list[int], list[int]]:
    own = [0, crc32(word, _KIND[b"w"]) & (DIMS - 1), crc32(word[-3:], _KIND[b"s"]) & (DIMS - 1)]
    if not word.isascii():
        own += [_h(b"p", s) for s in stems(word)]
    elif len(word) > 4:
        h = crc32(word[:4], _KIND[b"p"])
        own.append(h & (DIMS - 1))
        for i in range(4, min(7, len(word) - 1)):  # a longer beginning's checksum goes on from the shorter one's
            h = crc32(word[i : i + 1], h)
            own.append(h & (DIMS - 1))
    return own, [crc32(word, _KIND[b"b"]) & (DIMS - 1)], [crc32(word, _KIND[b"a"]) & (DIMS - 1)]


def _suspicious(docs: list[list[bytes]], y: np.ndarray, least: int = 5, times: float = 6.0) -> set[bytes]:
    """Word forms and beginnings (marked by a leading ^) of toxic documents that are `times` more frequent there."""
    def forms(words: list[bytes]) -> set[bytes]:
        own = set(words)
        return own | {b"^" + s for w in own for s in stems(w)}

    toxic, others = Counter(), Counter()
    for words, t in zip(docs, y.tolist(), strict=True):
        if t:
            toxic.update(forms(words))
    toxic = {f: n for f, n in toxic.items() if n >= least}
    often = set(toxic)
    for words, t in zip(docs, y.tolist(), strict=True):
        if not t:
            others.update(forms(words) & often)
    n1, n0 = y.sum() + 1, (y == 0).sum() + 1
    return {f for f in often if (toxic[f] + 0.5) / n1 >= times * (others[f] + 0.5) / n0}


def _originals(docs: list[list[bytes]], tables: int = 4) -> list[int]:
    """Places of documents less those that share half or more of their least shingle hashes with an earlier one: what copies repeat would pass for frequent."""
    seen: set[tuple[int, int]] = set()
    out = []
    for i, words in enumerate(docs):
        shingles = {b" ".join(words[k : k + 3]) for k in range(max(1, len(words) - 2))}
        least = {(t, min(crc32(x, 7919 * t + 1) for x in shingles)) for t in range(tables)}
        if len(least & seen) * 2 < tables:
            out.append(i)
        seen |= least
    return out


def _words(text: bytes | None) -> list[bytes]:
    return (text or b"").translate(WORD_BYTES).split()


def _summary(p: np.ndarray) -> tuple[float, float]:
    """Of a document's marginals, the expected number of toxic words, in all and in a thousand words: logs of one plus each."""
    many = float(p.sum())
    return float(np.log1p(many)), float(np.log1p(1000 * many / max(1, len(p))))


def fit(rows: list[tuple], most_words: int = 400_000) -> dict:
    """A model from (id, text, toxic) rows; without both classes, one that scores every text by the prior.

    The field trains on whole documents in the order of a hash of their ids: toxic ones up to half of `most_words`, then others up to all of it. Term statistics and the curve take all rows.
    """
    known: dict[bytes, bytes] = {}  # one object for each word
    docs = [[known.setdefault(w, w) for w in _words(None if t is None else t.encode())] for _, t, _ in rows]
    y = np.array([int(bool(t)) for *_, t in rows], np.int64)
    if not (len(y) and y.any() and not y.all()):
        prior = (y.sum() + 1) / (len(y) + 2)
        return {"weight": np.zeros((DIMS, 2), np.float32), "trans": np.zeros((2, 2)), "curve": np.array([0.0, 0.0, np.log(prior / (1 - prior))])}
    first = _originals(docs)
    marks = _suspicious([docs[i] for i in first], y[first])
    words, lengths, tags = [], [], []
    order = sorted(range(len(rows)), key=lambda i: (1 - y[i], *hash_order(rows[i][0])))
    share = {1: most_words // 2, 0: most_words}  # of words, by when each class stops
    marked = {w: int(w in marks or any(b"^" + s in marks for s in stems(w))) for i in order if y[i] for w in set(docs[i])}
    for i in order:
        if len(words) < share[int(y[i])]:
            words += docs[i]
            lengths.append(len(docs[i]))
            tags += map(marked.__getitem__, docs[i]) if y[i] else [0] * len(docs[i])
    weight, trans = crf.train(words, np.array(lengths), np.array(tags, np.int64), features, DIMS, 2)
    model = {"weight": weight.astype(np.float32), "trans": trans}
    lexicon = crf.Lexicon(model["weight"], features)
    told = [_summary(p) for i in range(0, len(docs), 200) for p in _scored(docs[i : i + 200], lexicon, trans)]
    model["curve"] = fit_logistic(np.array(told), y.astype(float))
    return model


def _scored(docs: list[list[bytes]], lexicon: crf.Lexicon, trans: np.ndarray) -> list[np.ndarray]:
    words = [w for d in docs for w in d]
    layout = crf.Layout(np.array([len(d) for d in docs], np.int64))
    p = crf.marginals(lexicon.scores(words, layout), trans, layout) if words else np.zeros(0)
    return np.split(p, np.cumsum([len(d) for d in docs])[:-1]) if docs else []


def fit_toxicity(docs: DataFrame, labels: DataFrame, rows: int = 6000, words: int = 400_000, label: str = "toxic", id_col: str = "doc_id", text_col: str = "text") -> dict:
    """A model from at most `rows` labelled documents outside the held-out part; its field trains on about `words` words of them."""
    return fit_in_task(labelled_sample(docs, labels, label, rows, id_col, text_col), partial(fit, most_words=words))


SPANS = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("marginal", T.DoubleType())]))


def score_toxicity(docs: DataFrame, model: dict, out: str = "toxic_score", spans: str = "toxic_spans", text_col: str = "text", least: float = 0.5) -> DataFrame:
    """docs with a score from 0 to 1 of each whole text, and the code-point spans of words (neighbours joined) whose marginal is `least` or more.

    Null and empty texts have the score of no words, and no spans. Columns of the added names are replaced.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)
    kept: list[crf.Lexicon] = []
    from pyspark.sql.pandas.types import to_arrow_type

    arrow_spans = to_arrow_type(SPANS)

    def work(batch: pa.RecordBatch):
        model = held.value
        if not kept:
            kept.append(crf.Lexicon(model["weight"], features))
        texts = texts_of(batch, text_col)
        at = _scored([_words(t) for t in texts], kept[0], model["trans"])
        curve = model["curve"]
        z = np.array([_summary(p) for p in at]) @ curve[:-1] + curve[-1]
        found = [_offsets(t, p, least) if len(p) and p.max() >= least else [] for t, p in zip(texts, at, strict=True)]
        return {out: pa.array(logistic(z), pa.float64()), spans: pa.array(found, arrow_spans)}

    return map_columns(docs, work, {out: T.DoubleType(), spans: SPANS}, 1 << 20)


def _offsets(text: bytes, p: np.ndarray, least: float) -> list[dict]:
    raw = np.frombuffer(text, np.uint8)
    chars = np.r_[0, np.cumsum((raw & 0xC0) != 0x80)]  # code points before each byte
    places = [m.span() for m in _WORD.finditer(text.translate(WORD_BYTES))]
    hits, out = np.flatnonzero(p >= least).tolist(), []
    for i in hits:
        a, b = int(chars[places[i][0]]), int(chars[places[i][1]])
        if out and out[-1]["last"] == i - 1:
            out[-1] |= {"end": b, "last": i, "marginal": max(out[-1]["marginal"], float(p[i]))}
        else:
            out.append({"start": a, "end": b, "marginal": float(p[i]), "last": i})
    return [{k: x[k] for k in ("start", "end", "marginal")} for x in out]
