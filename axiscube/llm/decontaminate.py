"""Benchmark decontamination by suffix arrays over the training shards.

A shard is a slice of an Arrow batch of documents. Its words become vocabulary ids of the benchmark (0 for
all others, which no benchmark suffix can match), and the suffixes that start at known words are sorted in full, by prefix doubling. Every benchmark
suffix is binary-searched in that array, sixteen words a step, until nothing is left of its range: that gives the interval of the places of its window, and its
neighbours where the range ends give the longest verbatim match. Intervals are marked, never listed place by place for each window, so repetitive texts cost
no more than others. It is one map over the documents; the benchmark goes to the executors in blocks of a checked size, a few at a time.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import WORD_BYTES, map_columns, materialise, texts_of

STEP = 16  # words that a step of the search compares
AT_ONCE = 8  # blocks of the benchmark that executors hold at a time


def words_of(text: bytes | None) -> list[bytes]:
    """Runs of ASCII letters, digits and all characters beyond ASCII, A-Z lower-cased. Null: none."""
    return (text or b"").translate(WORD_BYTES).split()


@dataclass
class Block:
    """Benchmark items of one broadcast: their words as ids from 1, each item closed by 0."""

    items: list
    vocabulary: dict[bytes, int]
    tokens: np.ndarray  # STEP zeros follow the last item
    left: np.ndarray  # words from each place to the end of its item
    owner: np.ndarray  # of each place, an index into items
    firsts: np.ndarray  # where each item begins
    window: np.ndarray  # words of the window that starts at each place; 0 where none does


def make_block(rows: list[tuple[object, bytes]], window: int) -> Block:
    vocabulary: dict[bytes, int] = {}
    ids = [[vocabulary.setdefault(w, len(vocabulary) + 1) for w in words_of(text)] for _, text in rows]
    sizes = np.array([len(x) for x in ids], np.int64)
    firsts = np.r_[0, np.cumsum(sizes + 1)]
    tokens = np.zeros(int(firsts[-1]) + STEP, np.int64)
    left, owner = np.zeros(int(firsts[-1]), np.int64), np.zeros(int(firsts[-1]), np.int64)
    for at, (start, own) in enumerate(zip(firsts.tolist(), ids, strict=False)):
        tokens[start : start + len(own)] = own
        left[start : start + len(own)] = np.arange(len(own), 0, -1)
        owner[start : start + len(own) + 1] = at
    least = np.minimum(sizes, window)[owner] if len(rows) else left
    return Block([r[0] for r in rows], vocabulary, tokens, left, owner, firsts[:-1], np.where((left >= least) & (left > 0), least, 0))


def blocks_of(benchmark: DataFrame, window: int, id_col: str, text_col: str, block_bytes: int) -> Iterator[Block]:
    """The stated query set, read in blocks of `block_bytes` of text; the driver holds one at a time. No items: one empty block."""
    rows, size, some = [], 0, False
    for row in benchmark.select(id_col, text_col).orderBy(id_col, text_col).toLocalIterator():
        text = (row[1] or "").encode()
        rows.append((row[0], text))
        size += len(text) + 64
        if size >= block_bytes:
            yield make_block(rows, window)
            rows, size, some = [], 0, True
    if rows or not some:
        yield make_block(rows, window)


def suffix_array(tokens: np.ndarray, most: int) -> np.ndarray:
    """The places of known words (tokens above 0) in the order of their suffixes up to `most` words or the next unknown word, by doubling the compared length; places whose rank is settled drop out."""
    places = np.flatnonzero(tokens > 0)
    rank = np.zeros(len(tokens) + 1, np.int64)  # 0: an unknown word or the end
    if not len(places):
        return places
    order = places[np.argsort(tokens[places], kind="stable")]
    key = tokens[order]
    fresh = np.r_[True, key[1:] != key[:-1]]
    rank[order] = np.maximum.accumulate(np.where(fresh, np.arange(len(order)), 0)) + 1
    size, length = np.diff(np.r_[np.flatnonzero(fresh), len(order)]), 1
    open_at = np.flatnonzero(np.repeat(size > 1, size))  # array places whose suffixes are still tied
    while len(open_at) and length < most:
        mine = order[open_at]
        first, second = rank[mine], rank[np.minimum(mine + length, len(tokens))]
        by = np.lexsort((second, first))  # open places lie in runs of one rank: each stays within its own
        order[open_at] = mine = mine[by]
        first, second = first[by], second[by]
        fresh = np.r_[True, (first[1:] != first[:-1]) | (second[1:] != second[:-1])]
        start = np.maximum.accumulate(np.where(fresh, np.arange(len(mine)), 0))
        rank[mine] = open_at[start] + 1
        size = np.diff(np.r_[np.flatnonzero(fresh), len(mine)])
        # Suffixes that have ended are equal for good.
        open_at = open_at[np.repeat((size > 1) & (second[fresh] > 0), size)]
        length *= 2
    return order


class Shard:
    """The suffix array of some documents' words, over the suffixes that start at a word of the block."""

    def __init__(self, docs: list[list[bytes]], block: Block) -> None:
        get = block.vocabulary.get
        self.sizes = np.fromiter(map(len, docs), np.int64, len(docs))
        self.bounds = np.r_[0, np.cumsum(self.sizes + 1)]
        flat = np.zeros(int(self.bounds[-1]) + STEP, np.int64)
        for start, words in zip(self.bounds.tolist(), docs, strict=False):
            if words:
                flat[start : start + len(words)] = [get(w, 0) for w in words]
        self.tokens = flat  # a 0 closes each document
        self.places = suffix_array(flat, int(block.left.max(initial=0)))

    def _words(self, ranks: np.ndarray, skip: np.ndarray) -> np.ndarray:
        """STEP words of suffixes after their first `skip`; none after an unknown one."""
        at = np.minimum(self.places[ranks] + skip, len(self.tokens) - STEP)
        rows = self.tokens[at[:, None] + np.arange(STEP)]
        return np.where(np.minimum.accumulate(rows > 0, axis=1), rows, 0)

    def _bound(self, words: np.ndarray, skip: int, low: np.ndarray, high: np.ndarray, after: bool) -> np.ndarray:
        """Where in low..high suffixes cease to be below (after: up to) the words, by their words after the first `skip`; a word of 0 ends the comparison."""
        low, high = low.copy(), high.copy()
        live = np.flatnonzero(low < high)
        while len(live):
            mid = (low[live] + high[live]) >> 1
            theirs, mine = self._words(mid, np.int64(skip)), words[live]
            differ = (theirs != mine) & (np.arange(STEP) < (mine > 0).sum(axis=1)[:, None])
            at = differ.argmax(axis=1)
            row = np.arange(len(live))
            up = np.where(differ[row, at], theirs[row, at] < mine[row, at], after)
            low[live] = np.where(up, mid + 1, low[live])
            high[live] = np.where(up, high[live], mid)
            live = live[low[live] < high[live]]
        return low

    def search(self, tokens: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of the words tokens[start : start + length]: the interval first..last of suffixes that begin with all of them, and how many of them the best suffix has."""
        n = len(starts)
        first, last, longest = np.zeros(n, np.int64), np.full(n, len(self.places), np.int64), np.zeros(n, np.int64)
        live, skip = np.arange(n), 0
        while len(live):
            words = tokens[np.minimum(starts[live] + skip, len(tokens) - STEP)[:, None] + np.arange(STEP)]
            words = np.where(np.arange(STEP) < (lengths[live] - skip)[:, None], words, 0)
            low = self._bound(words, skip, first[live], last[live], False)
            high = self._bound(words, skip, low, last[live], True)
            best = np.zeros(len(live), np.int64)
            for near, inside in ((low - 1, low > first[live]), (low, low < last[live])):
                pick = np.flatnonzero(inside)
                same = (self._words(near[pick], np.int64(skip)) == words[pick]) & (words[pick] > 0)
                best[pick] = np.maximum(best[pick], np.cumprod(same, axis=1).sum(axis=1))
            longest[live] = skip + best
            first[live], last[live] = low, high
            skip += STEP
            live = live[(low < high) & (lengths[live] > skip)]
        return first, last, longest


@dataclass
class Found:
    """What a block's items have in a shard."""

    longest: np.ndarray  # of each benchmark place, the words of its longest verbatim match
    hit: np.ndarray  # of each word of the shard, whether it lies in an occurrence of a window
    pairs: np.ndarray  # (2, n): documents and items that have one
    places: np.ndarray  # where windows start
    best: np.ndarray  # of each of them, the words of the longest match there
    source: np.ndarray  # and the benchmark place it is of


def find(docs: list[list[bytes]], block: Block) -> tuple[Shard, Found]:
    shard = Shard(docs, block)
    n = len(shard.places)
    every = np.flatnonzero(block.left > 0)
    first, last, longest = shard.search(block.tokens, every, block.left[every])
    whole = np.zeros(len(block.left), np.int64)
    whole[every] = longest
    starts = every[(block.window[every] > 0) & (longest >= block.window[every])]
    a, b, _ = shard.search(block.tokens, starts, block.window[starts])
    edge = np.zeros(len(shard.tokens) + 1, np.int64)
    begins = np.zeros(n, bool)
    doc_of = np.searchsorted(shard.bounds, shard.places, "right") - 1
    pairs = [np.zeros((2, 0), np.int64)]
    for size in np.unique(block.window[starts]).tolist():
        pick = np.flatnonzero(block.window[starts] == size)
        # Windows of one length have equal or disjoint intervals, so all of them together have each place once at most.
        lows, index = np.unique(a[pick], return_index=True)
        counts = (b - a)[pick][index]
        ranks = np.repeat(lows - np.r_[0, np.cumsum(counts)[:-1]], counts) + np.arange(counts.sum())
        begins[ranks] = True
        np.add.at(edge, shard.places[ranks], 1)
        np.add.at(edge, shard.places[ranks] + size, -1)
        held = np.unique(np.stack([np.repeat(np.arange(len(lows)), counts), doc_of[ranks]]), axis=1)  # (interval, document)
        own = np.unique(np.stack([np.searchsorted(lows, a[pick]), block.owner[starts[pick]]]), axis=1)  # (interval, item)
        at, many = np.searchsorted(own[0], held[0]), np.searchsorted(own[0], held[0], "right")
        k = many - at
        items = own[1][np.repeat(at - np.r_[0, np.cumsum(k)[:-1]], k) + np.arange(k.sum())]
        pairs.append(np.unique(np.stack([np.repeat(held[1], k), items]), axis=1))
    marked = np.flatnonzero(begins)
    best, source = _longest_at(shard, block, every, first, marked)
    by = np.argsort(shard.places[marked], kind="stable")
    return shard, Found(whole, np.cumsum(edge[:-1]) > 0, np.unique(np.concatenate(pairs, axis=1), axis=1), shard.places[marked][by], best[by], source[by])


def _longest_at(shard: Shard, block: Block, every: np.ndarray, first: np.ndarray, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of some suffixes of the shard, the words of the longest match with any benchmark suffix, and the first benchmark place that has it: that of a neighbour among the benchmark suffixes in order."""
    order = _sorted_block(block, every)
    slot = np.searchsorted(np.maximum.accumulate(first[order]), ranks, "right")  # benchmark suffixes that do not come after each
    best, source = np.zeros(len(ranks), np.int64), np.zeros(len(ranks), np.int64)
    for side in (slot - 1, slot):
        pick = np.flatnonzero((side >= 0) & (side < len(order)))
        theirs = every[order[side[pick]]]
        n, live, skip = np.zeros(len(pick), np.int64), np.arange(len(pick)), 0
        while len(live):
            at = np.minimum(theirs[live] + skip, len(block.tokens) - STEP)
            words = block.tokens[at[:, None] + np.arange(STEP)]
            got = np.cumprod((shard._words(ranks[pick[live]], np.int64(skip)) == words) & (words > 0), axis=1).sum(axis=1)
            n[live] += got
            skip += STEP
            live = live[got == STEP]
        more = n > best[pick]
        best[pick[more]], source[pick[more]] = n[more], theirs[more]
    return best, source


def _sorted_block(block: Block, every: np.ndarray) -> np.ndarray:
    """Indices into `every`, the benchmark suffixes in order; kept with the block."""
    kept = getattr(block, "_order", None)
    if kept is None:
        order = suffix_array(block.tokens, int(block.left.max(initial=0)))
        kept = block._order = np.searchsorted(every, order)
    return kept


SPAN = T.StructType([T.StructField(n, T.LongType()) for n in ("start", "end", "longest", "at", "item_start")])


def _spans(hit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    step = np.diff(np.r_[0, hit.astype(np.int8), 0])
    return np.flatnonzero(step == 1), np.flatnonzero(step == -1)


def find_matches(
    docs: DataFrame,
    benchmark: DataFrame,
    window: int = 10,
    text_col: str = "text",
    bench_id: str = "item_id",
    bench_text: str = "text",
    block_bytes: int = 8 << 20,
) -> DataFrame:
    """docs with n_words, n_hit, items (ids with an occurring window, an array) and matches: the runs of hit words start..end of the document, each with its
    longest verbatim match (its words, where `at` in the document, of which item and from which of its words on; the first of equal ones).

    A window is `window` consecutive words of an item; an item of fewer words, but not none, is one window. Items without words never match; null texts
    have no words; columns of the added names are replaced; an empty benchmark leaves all documents clean.
    """
    kind = benchmark.schema[bench_id].dataType
    match_type = T.ArrayType(T.StructType([T.StructField("item_id", kind), *SPAN.fields]))
    added = {"n_words": T.LongType(), "n_hit": T.LongType(), "items": T.ArrayType(kind), "matches": match_type}
    from pyspark.sql.pandas.types import to_arrow_type

    arrow_type = to_arrow_type(match_type)
    items_type = to_arrow_type(T.ArrayType(kind))
    sc = docs.sparkSession.sparkContext
    out, holders = docs, []
    for number, block in enumerate(blocks_of(benchmark, window, bench_id, bench_text, block_bytes)):
        if len(holders) == AT_ONCE:
            out = materialise(out, "matches")
            for h in holders:
                h.destroy()
            holders = []
        holders.append(sc.broadcast(block))

        def work(batch: pa.RecordBatch, held=holders[-1], more=number > 0):
            block = held.value
            docs = [words_of(t) for t in texts_of(batch, text_col)]
            shard, found = find(docs, block)
            names = [[] for _ in docs]
            for d, i in found.pairs.T.tolist():
                names[d].append(block.items[i])
            rows = []
            cuts = np.searchsorted(found.places, shard.bounds)
            for d, (start, n, a, b) in enumerate(zip(shard.bounds.tolist(), shard.sizes.tolist(), cuts.tolist(), cuts[1:].tolist(), strict=False)):
                mine = []
                if a < b:
                    lows, highs = _spans(found.hit[start : start + n])
                    inner = np.searchsorted(found.places[a:b] - start, lows)
                    for x, y, p, q in zip(lows.tolist(), highs.tolist(), inner.tolist(), [*inner[1:].tolist(), b - a], strict=True):
                        top = a + p + int(found.best[a + p : a + q].argmax())
                        src = int(found.source[top])
                        own = int(block.owner[src])
                        mine.append({"item_id": block.items[own], "start": x, "end": y, "longest": int(found.best[top]), "at": int(found.places[top]) - start, "item_start": src - int(block.firsts[own])})
                rows.append(mine)
            if more:
                old = batch.column(batch.schema.get_field_index("matches")).to_pylist()
                rows = [_joined(x, y) for x, y in zip(old, rows, strict=True)]
                names = [x + y for x, y in zip(batch.column(batch.schema.get_field_index("items")).to_pylist(), names, strict=True)]
            return {
                "n_words": pa.array(shard.sizes, pa.int64()),
                "n_hit": pa.array([sum(m["end"] - m["start"] for m in ms) for ms in rows], pa.int64()),
                "items": pa.array([sorted(set(x), key=lambda i: (i is None, str(i))) for x in names], items_type),
                "matches": pa.array(rows, arrow_type),
            }

        out = map_columns(out, work, added)
    return out


def _joined(old: list[dict], new: list[dict]) -> list[dict]:
    """Runs of hit words of two blocks as one list; those that touch are one run, with the longer match."""
    out: list[dict] = []
    for m in sorted([*old, *new], key=lambda m: (m["start"], m["end"])):
        if out and m["start"] <= out[-1]["end"]:
            top = m if m["longest"] > out[-1]["longest"] else out[-1]
            out[-1] = top | {"start": out[-1]["start"], "end": max(out[-1]["end"], m["end"])}
        else:
            out.append(m)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """docs without those that hold any window of a benchmark item; the columns stay those of docs."""
    names = docs.columns
    return find_matches(docs, benchmark, **options).where("n_hit = 0").select(*names)
