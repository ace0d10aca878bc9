"""Linear-chain conditional random field over hashed word features: a text is one sequence.

The recursions are over whole texts, yet not a word at a time: each sequence is cut into pieces, what a piece does to any state that enters it is worked out for all
pieces together, the states are carried from piece to piece, and then all pieces run from the states that enter them. The result is that of one long recursion.
"""

from __future__ import annotations

from array import array
from collections.abc import Callable

import numpy as np

PIECE = 64
NEVER = -1e30


class Layout:
    """Sequences of given lengths that lie one after the other, as pieces of PIECE tokens at most; pieces are ordered from long to short."""

    def __init__(self, lengths: np.ndarray) -> None:
        lengths = np.asarray(lengths, np.int64)
        lengths = lengths[lengths > 0]
        starts = np.cumsum(lengths) - lengths
        self.n = int(lengths.sum())
        self.first = np.zeros(self.n, bool)
        self.first[starts] = True
        count = -(-lengths // PIECE)
        own = np.repeat(np.arange(len(lengths)), count)
        turn = np.arange(len(own)) - np.repeat(np.cumsum(count) - count, count)
        length = np.minimum(PIECE, lengths[own] - turn * PIECE)
        order = np.argsort(-length, kind="stable")
        self.begin, self.length = (starts[own] + turn * PIECE)[order], length[order]
        self.end = self.begin + self.length - 1
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        by_turn = np.argsort(turn, kind="stable")
        cuts = np.searchsorted(turn[by_turn], np.arange(1, int(turn.max(initial=-1)) + 1))
        #: For each turn, the pieces that have it, and for all but the first the pieces before them.
        self.turns = [(place[i], place[i - 1] if k else None) for k, i in enumerate(np.split(by_turn, cuts))] if len(order) else []
        self.last = np.ones(len(order), bool)
        for _, before in self.turns[1:]:
            self.last[before] = False
        most = int(self.length[0]) if len(order) else 0
        self.active = np.searchsorted(-self.length, -np.arange(most), "left")  # pieces longer than t

    def steps(self):
        for t, k in enumerate(self.active.tolist()):
            yield t, self.begin[:k] + t


def _passages(e: np.ndarray, trans: np.ndarray, layout: Layout) -> np.ndarray:
    """(pieces, K, K): the score of the best way through each piece from a tag of its first token to one of its last, all emissions included."""
    k = e.shape[1]
    through = np.full((len(layout.begin), k, k), NEVER)
    through[:, np.arange(k), np.arange(k)] = e[layout.begin]
    for t, idx in layout.steps():
        if t:
            m = len(idx)
            through[:m] = (through[:m, :, :, None] + trans[None, None]).max(axis=2) + e[idx][:, None, :]
    return through


def _scaled(x: np.ndarray) -> np.ndarray:
    """Rows (or matrices) as shares; only their proportions count."""
    return x / np.maximum(x.sum(axis=tuple(range(1, x.ndim)), keepdims=True), 1e-300)


def forward_backward(e: np.ndarray, trans: np.ndarray, layout: Layout) -> tuple[np.ndarray, np.ndarray, float]:
    """(marginals (n, K), expected transitions (K, K), log partition) for emission scores e: the recursions on weights that are scaled at every step."""
    if not len(e):
        return np.zeros(e.shape), np.zeros(trans.shape), 0.0
    top = e.max(axis=1, keepdims=True)
    weight, move = np.exp(e - top), np.exp(trans - trans.max())
    k = e.shape[1]
    steps = [idx for _, idx in layout.steps()]
    through = np.zeros((len(layout.begin), k, k))  # of all ways from a tag of a piece's first token to one of its last
    through[:, np.arange(k), np.arange(k)] = weight[layout.begin]
    for idx in steps[1:]:
        through[: len(idx)] = _scaled((through[: len(idx)] @ move) * weight[idx][:, None, :])
    enter, leave = np.ones((len(through), k)), np.ones((len(through), k))
    for own, before in layout.turns[1:]:
        enter[own] = _scaled(np.einsum("pi,pij->pj", enter[before], through[before]) @ move)
    for own, before in layout.turns[:0:-1]:
        leave[before] = _scaled(np.einsum("pij,pj->pi", through[own], leave[own]) @ move.T)
    a, b = np.empty_like(e), np.empty_like(e)
    total = np.empty(len(e))
    for t, idx in enumerate(steps):
        got = (a[idx - 1] @ move if t else enter) * weight[idx]
        total[idx] = got.sum(axis=1)
        a[idx] = got / total[idx][:, None]
    b[layout.end] = leave
    for idx in steps[:0:-1]:
        b[idx - 1] = _scaled((weight[idx] * b[idx]) @ move.T)
    marginal = _scaled(a * b)
    idx = np.flatnonzero(~layout.first)
    after = weight[idx] * b[idx]
    each = 1 / np.maximum(((a[idx - 1] @ move) * after).sum(axis=1), 1e-300)
    pairs = ((a[idx - 1] * each[:, None]).T @ after) * move
    # What a piece was entered with was scaled once more.
    begin = layout.begin[~layout.first[layout.begin]]
    log_z = np.log(total).sum() + top.sum() + trans.max() * len(idx) + np.log((a[begin - 1] @ move).sum(axis=1)).sum()
    return marginal, pairs, float(log_z)


def marginals(e: np.ndarray, trans: np.ndarray, layout: Layout) -> np.ndarray:
    """(n,) probability of tag 1 of a two-tag chain: the forward and backward recursions on odds, each step of which is a fraction of linear forms."""
    if not len(e):
        return np.zeros(0)
    x = np.exp(np.clip(e[:, 1] - e[:, 0], -30, 30))
    (oo, oi), (io, ii) = np.exp(trans)
    steps = [idx for _, idx in layout.steps()]
    # Each piece as two linear forms of the odds before it (forwards: numerator over denominator) and of those after it (backwards).
    size = len(layout.begin)
    fwd, bwd = np.zeros((size, 2, 2)), np.zeros((size, 2, 2))
    fwd[:] = bwd[:] = np.eye(2)
    for t, idx in enumerate(steps):
        m, y = len(idx), x[idx]
        top, low = fwd[:m, 0].copy(), fwd[:m, 1].copy()
        fwd[:m, 0], fwd[:m, 1] = y[:, None] * (ii * top + oi * low), io * top + oo * low
        fwd[:m] /= fwd[:m].max(axis=(1, 2), keepdims=True)
    for t in range(len(steps) - 1, -1, -1):
        idx = steps[t]
        m, y = len(idx), x[idx][:, None]
        top, low = bwd[:m, 0].copy(), bwd[:m, 1].copy()
        bwd[:m, 0], bwd[:m, 1] = ii * y * top + io * low, oi * y * top + oo * low
        bwd[:m] /= bwd[:m].max(axis=(1, 2), keepdims=True)
    before, after = np.empty(size), np.ones(size)  # odds at the token before each piece, and those that its last token gets from behind
    for k, (own, prev) in enumerate(layout.turns):
        if not k:
            continue
        if k == 1:
            # What precedes the first piece is nothing: its first odds are those of its own emission.
            start = x[layout.begin[prev]]
            before[own] = _first_piece(start, x, layout, prev, (oo, oi, io, ii))
        else:
            p = before[prev]
            before[own] = (fwd[prev, 0, 0] * p + fwd[prev, 0, 1]) / (fwd[prev, 1, 0] * p + fwd[prev, 1, 1])
    for own, prev in layout.turns[:0:-1]:
        g = after[own]
        after[prev] = (bwd[own, 0, 0] * g + bwd[own, 0, 1]) / (bwd[own, 1, 0] * g + bwd[own, 1, 1])
    f, g = np.empty_like(x), np.empty_like(x)
    opens = layout.first[layout.begin]
    p = np.where(opens, 0.0, before)
    f[layout.begin] = np.where(opens, x[layout.begin], x[layout.begin] * (oi + p * ii) / (oo + p * io))
    for idx in steps[1:]:
        q = f[idx - 1]
        f[idx] = x[idx] * (oi + q * ii) / (oo + q * io)
    g[layout.end] = after
    for idx in steps[:0:-1]:
        y = x[idx] * g[idx]
        g[idx - 1] = (io + ii * y) / (oo + oi * y)
    odds = f * g
    return odds / (1 + odds)


def _first_piece(odds: np.ndarray, x: np.ndarray, layout: Layout, pieces: np.ndarray, rates: tuple[float, float, float, float]) -> np.ndarray:
    """The odds at the last token of full first pieces."""
    oo, oi, io, ii = rates
    for t in range(1, PIECE):
        y = x[layout.begin[pieces] + t]
        odds = y * (oi + odds * ii) / (oo + odds * io)
    return odds


def viterbi(e: np.ndarray, trans: np.ndarray, layout: Layout) -> np.ndarray:
    """The best tag of each token; ties go to the smaller tag."""
    n, k = e.shape
    if not n:
        return np.zeros(0, np.int64)
    through, enter = _passages(e, trans, layout), np.zeros((len(layout.begin), k))
    for own, before in layout.turns[1:]:
        left = (enter[before][:, :, None] + through[before]).max(axis=1)
        enter[own] = (left[:, :, None] + trans[None]).max(axis=1)
    best, back = np.empty_like(e), np.zeros(e.shape, np.int8)
    steps = [idx for _, idx in layout.steps()]
    for t, idx in enumerate(steps):
        if t:
            s = best[idx - 1][:, :, None] + trans[None]
            back[idx] = s.argmax(axis=1)
            best[idx] = e[idx] + s.max(axis=1)
        else:
            best[idx] = e[idx] + enter
    # Each piece is traced back from every tag that it may end with; then the ends are settled from the last piece to the first.
    traced = np.empty(e.shape, np.int8)
    traced[layout.end] = np.arange(k)
    for idx in steps[:0:-1]:
        traced[idx - 1] = np.take_along_axis(back[idx], traced[idx], axis=1)
    ends = np.zeros(len(layout.begin), np.int64)
    ends[layout.last] = best[layout.end[layout.last]].argmax(axis=1)
    for own, before in layout.turns[:0:-1]:
        head = traced[layout.begin[own], ends[own]]
        ends[before] = (best[layout.end[before]] + trans[:, head].T).argmax(axis=1)
    tags = np.empty(n, np.int64)
    for idx in steps:
        tags[idx] = traced[idx, ends[: len(idx)]]
    return tags


class Lexicon:
    """Emission scores of words as themselves, as the word before and as the word after, kept for at most `most` words."""

    def __init__(self, weight: np.ndarray, features: Callable[[bytes], tuple[list[int], list[int], list[int]]], most: int = 1 << 17) -> None:
        self.weight, self.features, self.most = weight, features, most
        self.ids: dict[bytes, int] = {}
        self.rows = np.zeros((0, 3, weight.shape[1]), np.float32)

    def scores(self, words: list[bytes], layout: Layout) -> np.ndarray:
        if len(self.ids) > self.most:
            self.ids, self.rows = {}, self.rows[:0]
        new = [w for w in dict.fromkeys(words) if w not in self.ids]
        if new:
            for w in new:
                self.ids[w] = len(self.ids)
            made = [self.features(w) for w in new]
            out = np.empty((len(new), 3, self.weight.shape[1]), np.float32)
            for role in range(3):
                flat = np.array([f for m in made for f in m[role]], np.int64)
                cuts = np.r_[0, np.cumsum([len(m[role]) for m in made])[:-1]]
                out[:, role] = np.add.reduceat(self.weight[flat], cuts, axis=0)
            self.rows = np.concatenate([self.rows, out])
        ids = np.fromiter(map(self.ids.__getitem__, words), np.int64, len(words))
        e = self.rows[ids, 0].astype(np.float64)
        if len(ids) > 1:
            joined = ~layout.first[1:]
            e[1:][joined] += self.rows[ids[:-1][joined], 1]
            e[:-1][joined] += self.rows[ids[1:][joined], 2]
        return e


def train(
    words: list[bytes],
    lengths: np.ndarray,
    tags: np.ndarray,
    features: Callable[[bytes], tuple[list[int], list[int], list[int]]],
    dims: int,
    k: int,
    extra: np.ndarray | None = None,
    rounds: int = 40,
    rate: float = 0.5,
    ridge: float = 1e-4,
) -> tuple[np.ndarray, np.ndarray]:
    """(weights (dims, k), transitions (k, k)) by adaptive gradient ascent on the whole likelihood. extra: a feature more for each token (of its file)."""
    layout = Layout(lengths)
    distinct = {w: i for i, w in enumerate(dict.fromkeys(words))}
    ids = np.fromiter(map(distinct.__getitem__, words), np.int64, len(words))
    flat, owner = [array("q") for _ in range(3)], [array("q") for _ in range(3)]
    for i, w in enumerate(distinct):
        for role, f in enumerate(features(w)):
            flat[role].extend(f)
            owner[role].extend([i] * len(f))
    flat, owner = ([np.frombuffer(x, np.int64) for x in xs] for xs in (flat, owner))
    weight, trans = np.zeros((dims, k)), np.zeros((k, k))
    square, square_t = np.full((dims, k), 1e-8), np.full((k, k), 1e-8)
    joined = np.flatnonzero(~layout.first)
    seen_pairs = np.zeros((k, k))
    np.add.at(seen_pairs, (tags[joined - 1], tags[joined]), 1)
    truth = np.zeros((len(words), k))
    truth[np.arange(len(words)), tags] = 1

    def summed(role: int, values: np.ndarray, rows: int) -> np.ndarray:
        return np.stack([np.bincount(role, values[:, c], rows) for c in range(k)], axis=1)

    for _ in range(rounds):
        table = [summed(o, weight[f], len(distinct)) for f, o in zip(flat, owner, strict=True)]
        e = table[0][ids]
        e[joined] += table[1][ids[joined - 1]]
        e[joined - 1] += table[2][ids[joined]]
        if extra is not None:
            e += weight[extra]
        marginal, pairs, _ = forward_backward(e, trans, layout)
        diff = truth - marginal
        grad = -ridge * len(words) * 1e-3 * weight
        for role, rows in enumerate((summed(ids, diff, len(distinct)), summed(ids[joined - 1], diff[joined], len(distinct)), summed(ids[joined], diff[joined - 1], len(distinct)))):
            grad += summed(flat[role], rows[owner[role]], dims)
        if extra is not None:
            grad += summed(extra, diff, dims)
        square += grad**2
        weight += rate * grad / np.sqrt(square)
        grad_t = seen_pairs - pairs
        square_t += grad_t**2
        trans += rate * grad_t / np.sqrt(square_t)
    return weight, trans
