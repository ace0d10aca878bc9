"""Secret scans: base patterns, and a begin/inside/outside conditional random field decoded by Viterbi.

The field is trained on tokens that the base patterns mark in a bounded sample of documents, with features
of shape, parts, length, neighbouring words and of the file, but not of a secret's own characters, so that it also tags secrets of
other names and forms. Base spans always stay; decoded spans that touch none of them are added.
"""

from __future__ import annotations

import re
from collections import Counter
from functools import partial
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import crf
from .common import map_columns, one_text_each, texts_of
from .models import fit_in_task, hash_order

DIMS = 1 << 16
OUT, BEGIN, INSIDE = 0, 1, 2
# The base patterns and the least lengths of what they find.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")  # runs, as a shorter one has no part of 32
ASSIGN_LEAST, ACCESS_LEAST = 8, 16
KINDS = ("assign", "access", "hex")
_NAMES = ("password", "passwd", "secret", "token", "api")
_TOKEN = re.compile(rb"[^\x09-\x0d\x20]+")
_EDGE = "\"'`()[]{}<>,;"


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) in code points, by start and then kind."""
    out = []
    low = text.lower() if len(text.lower()) == len(text) else None
    if low is None or any(n in low for n in _NAMES):
        out += [("assign", *m.span()) for m in ASSIGN.finditer(text) if len(m[2]) >= ASSIGN_LEAST]
    if "AKIA" in text:
        out += [("access", *m.span()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    out += [("hex", *m.span()) for m in HEX.finditer(text)]
    return sorted(out, key=lambda s: (s[1], KINDS.index(s[0]), s[2]))


def _h(kind: str, x: object) -> int:
    return crc32(f"{kind}\0{x}".encode()) & (DIMS - 1)


def _shape(w: str) -> str:
    """Character classes with runs collapsed."""
    out = ""
    for ch in w[:64]:
        c = "a" if ch.islower() else "A" if ch.isupper() else "0" if ch.isdigit() else ch if ord(ch) < 128 else "u"
        if not out.endswith(c):
            out += c
    return out[:12]


_EDGE_BYTES = _EDGE.encode()


def _plain_form(core: bytes, size: int) -> tuple | None:
    """The form of a short word of letters in one of the usual cases, without a look at each letter; None for others."""
    if len(core) >= 16:
        return None
    w = core if core.isascii() else core.decode("utf-8", "replace")
    if not w.isalpha():
        return None
    if w.islower():
        return ("a", size, 1, "", False, 0)
    if w.isupper():
        return ("A", size, 1, "", False, 0)
    return ("Aa", size, 2, "", False, 0) if w.istitle() else None


class WordFeatures:
    """Features of words as themselves and as neighbours. Words of one form share their features; a name counts only if it is one of `names`, those that stood in or beside marked tokens in training."""

    def __init__(self, names: frozenset[bytes]) -> None:
        self.names = names
        self.known: dict[tuple, tuple[list[int], list[int], list[int]]] = {}

    def __call__(self, word: bytes) -> tuple[list[int], list[int], list[int]]:
        core = word.strip(_EDGE_BYTES).rstrip(b".")
        name = re.split(rb"[:=\"']", core, maxsplit=1)[0].lower() if b"=" in core or b":" in core else core.lower()
        name = name if name in self.names else b""
        size = min(len(core) // 4, 12)
        form = _plain_form(core, size)
        if form is None:
            w = core.decode("utf-8", "replace")
            kinds = sum((any(c.islower() for c in w), any(c.isupper() for c in w), any(c.isdigit() for c in w), any(not c.isalnum() for c in w)))
            odd = len(w) >= 16 and all(c in "0123456789abcdef" for c in w)
            form = (_shape(w), size, kinds, "".join(c for c in "=:_-+/" if c in w), odd, sum(c.isdigit() for c in w) * 4 // max(1, len(w)))
        key = (name, form)
        made = self.known.get(key)
        if made is None:
            if len(self.known) >= 1 << 15:
                self.known.clear()
            shape, size, kinds, marks, odd, digits = form
            own = [0, _h("shape", shape), _h("size", size), _h("kinds", (kinds, size)), _h("name", name), _h("marks", (marks, size)), _h("hex", odd), _h("digits", digits)]
            made = self.known[key] = own, [_h("before", name), _h("bshape", shape)], [_h("after", name), _h("ashape", shape)]
        return made


def _names_near(words: list[bytes], tags: list[int], most: int = 4000) -> frozenset[bytes]:
    """The commonest name parts of marked tokens and of the word before each."""
    seen: Counter[bytes] = Counter()
    for i in np.flatnonzero(np.array(tags)).tolist():
        for w in words[max(0, i - 1) : i + 1]:
            core = w.strip(_EDGE_BYTES).rstrip(b".")
            name = re.split(rb"[:=\"']", core, maxsplit=1)[0].lower()
            if 0 < len(name) <= 20:
                seen[name] += 1
    return frozenset(n for n, k in sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:most] if k > 2)


def _file(text: bytes) -> int:
    """A feature of the whole file: how much of it is assignments, digits and lines."""
    n = max(1, len(text))
    return _h("file", (min(3, 200 * (text.count(b"=") + text.count(b":")) // n), min(4, n.bit_length() // 4), b"{" in text))


def _tokens(text: bytes) -> list[bytes]:
    return text.split()  # on [\x09-\x0d\x20]


def _tagged(text: str) -> list[int]:
    """The tags that the base patterns give each token."""
    spans = base_spans(text)
    raw = text.encode()
    if not spans:
        return [OUT] * len(_tokens(raw))
    byte_at = np.r_[0, np.cumsum([len(c.encode()) for c in text])]
    marks = [(int(byte_at[a]), int(byte_at[b])) for _, a, b in spans]
    tags, last = [], -1
    for m in _TOKEN.finditer(raw):
        hit = next((i for i, (a, b) in enumerate(marks) if a < m.end() and m.start() < b), -1)
        tags.append(OUT if hit < 0 else INSIDE if hit == last else BEGIN)
        last = hit
    return tags


def fit(rows: list[tuple], most_words: int = 300_000) -> dict:
    """A model from (id, text) rows in the order of a hash of their ids: texts with base spans up to half of `most_words`, then others up to all of it."""
    texts = [t for _, t in sorted(rows, key=lambda r: hash_order(r[0])) if t]
    marked = [t for t in texts if base_spans(t)]
    plain = [t for t in texts if not base_spans(t)]
    words, lengths, tags, extra = [], [], [], []
    for part, most in ((marked, most_words // 2), (plain, most_words)):
        for t in part:
            if len(words) >= most:
                break
            raw = t.encode()
            mine = _tokens(raw)
            words += mine
            lengths.append(len(mine))
            tags += _tagged(t)
            extra += [_file(raw)] * len(mine)
    if not marked:
        return {"weight": np.tile([1.0, 0.0, 0.0], (DIMS, 1)).astype(np.float32), "trans": np.zeros((3, 3)), "names": frozenset()}
    names = _names_near(words, tags)
    weight, trans = crf.train(words, np.array(lengths), np.array(tags, np.int64), WordFeatures(names), DIMS, 3, np.array(extra, np.int64))
    trans[OUT, INSIDE] = -1e4  # a secret begins before it goes on
    return {"weight": weight.astype(np.float32), "trans": trans, "names": names}


def fit_secrets(docs: DataFrame, rows: int = 6000, words: int = 300_000, id_col: str = "doc_id", text_col: str = "text") -> dict:
    """A model from at most `rows` documents, chosen by a hash of the id (of rows that repeat one, the least text), of which about `words` words train it; only the ids are ranked and broadcast."""
    ids = docs.select(F.col(id_col).alias("_id")).where("_id is not null").distinct().orderBy(F.xxhash64("_id"), "_id").limit(rows)
    sample = one_text_each(docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(ids), "_id"))
    return fit_in_task(sample, partial(fit, most_words=words))


def crf_spans(texts: list[bytes], model: dict, lexicon: crf.Lexicon, caution: float = 1.0) -> list[list[tuple[int, int]]]:
    """Byte spans of the tokens that Viterbi decoding tags; `caution` is added to each token's score of lying outside."""
    tokens = [_tokens(t) for t in texts]
    words = [w for d in tokens for w in d]
    if not words:
        return [[] for _ in texts]
    layout = crf.Layout(np.array([len(d) for d in tokens], np.int64))
    e = lexicon.scores(words, layout) + np.repeat(model["weight"][[_file(t) for t in texts]], [len(d) for d in tokens], axis=0)
    e[:, OUT] += caution
    e[layout.first, INSIDE] -= 1e4  # no text opens inside a secret
    parts = np.split(crf.viterbi(e, model["trans"], layout), np.cumsum([len(d) for d in tokens])[:-1])
    out = []
    for text, tags in zip(texts, parts, strict=True):
        spans: list[tuple[int, int]] = []
        if tags.any():
            places = [m.span() for m in _TOKEN.finditer(text)]
            open_at = -2
            for i in np.flatnonzero(tags).tolist():
                if tags[i] == INSIDE and open_at == i - 1:
                    spans[-1] = (spans[-1][0], places[i][1])
                else:
                    spans.append(places[i])
                open_at = i
        out.append(spans)
    return out


SPAN = T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType())])


def find_secrets(docs: DataFrame, model: dict, out: str = "secrets", text_col: str = "text") -> DataFrame:
    """docs with an array of (kind, start, end): the base spans and, as kind "crf", the decoded ones that touch none. Code points, end exclusive. Null and empty texts have none."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    kept: list[crf.Lexicon] = []
    from pyspark.sql.pandas.types import to_arrow_type

    kind = to_arrow_type(T.ArrayType(SPAN))

    def work(batch: pa.RecordBatch):
        model = held.value
        if not kept:
            kept.append(crf.Lexicon(model["weight"], WordFeatures(model["names"])))
        texts = [t or b"" for t in texts_of(batch, text_col)]
        rows = []
        for raw, more in zip(texts, crf_spans(texts, model, kept[0]), strict=True):
            text = raw.decode()
            spans = base_spans(text)
            for a, b in more:
                s, e = len(raw[:a].decode()), len(raw[:b].decode())
                while s < e and text[s] in _EDGE:
                    s += 1
                while e > s and text[e - 1] in _EDGE:
                    e -= 1
                if s < e and not any(x < e and s < y for _, x, y in spans):
                    spans.append(("crf", s, e))
            rows.append([{"kind": k, "start": x, "end": y} for k, x, y in sorted(spans, key=lambda p: (p[1], (*KINDS, "crf").index(p[0]), p[2]))])
        return {out: pa.array(rows, kind)}

    return map_columns(docs, work, {out: T.ArrayType(SPAN)}, 1 << 20)
