"""SimHash near-duplicates by multi-index hashing.

Fingerprints are computed in one map. Distinct fingerprints alone go on: each is stored under its `segments`
segment values and looks up the small Hamming ball around each of them (radius // segments bits; one-bit
flips are enumerated from 0 to 1 only, as one of the two fingerprints has the 0). Table matches meet in a
sorted partition, complete distances are verified there, and a run of one segment value passes on a spanning
forest of its links, never all of its pairs. Components over the forests give each document its class.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import accumulate, combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, discard, fresh, map_columns, materialise, sliced, texts_of, trimmed
from .components import connected_components, forest
from .repeats import Repeats
from pyspark.sql import types as T

BITS = 64
_digest = xxhash.xxh64_intdigest


def fingerprint(text: bytes | None, shingle: int, seed: int = 42, chunk: int = 1 << 17) -> int:
    """A bit is 1 where over half of the shingles' hashes (XXH64, repeats included) have it. No words: 0; fewer words than a shingle: one shingle of them all."""
    words = (text or b"").translate(LOWER).split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = list(accumulate(len(w) + 1 for w in words))
    k = min(shingle, len(words))
    starts = [0, *ends[: len(words) - k]]
    counts, n = np.zeros(BITS, np.int64), len(starts)
    for at in range(0, n, chunk):
        hashes = np.array([_digest(joined[s : e - 1], seed) for s, e in zip(starts[at : at + chunk], ends[k - 1 + at : k - 1 + at + chunk])], np.uint64)
        counts += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > n, bitorder="little").view(np.uint64)[0])


def with_fingerprint(docs: DataFrame, shingle: int = 5, seed: int = 42, text_col: str = "text", out: str = "fingerprint") -> DataFrame:
    """docs with a signed 64-bit fingerprint (a column of that name is replaced). Null and blank texts: 0."""

    def work(batch: pa.RecordBatch):
        fps = [fingerprint(t, shingle, seed) for t in texts_of(batch, text_col)]
        return {out: pa.array(np.array(fps, np.uint64).view(np.int64))}

    return map_columns(docs, work, {out: T.LongType()})


def _spans(segments: int) -> list[tuple[int, int]]:
    cuts = [BITS * i // segments for i in range(segments + 1)]
    return list(zip(cuts, cuts[1:]))


def _ball(values: np.ndarray, width: int, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, keys) of the ball around each value without its centre; for radius 1 in the direction 0 to 1 only."""
    rows = np.arange(len(values))
    for r in range(1, radius + 1):
        for bits in combinations(range(width), r):
            mask = np.uint64(sum(1 << b for b in bits))
            pick = (values & mask) == 0 if radius == 1 else np.ones(len(values), bool)
            yield rows[pick], values[pick] ^ mask


def _index_rows(fps: np.ndarray, segments: int, radius: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, bool]]:
    """(segment, key, fingerprint, stored) rows."""
    for s, (a, b) in enumerate(_spans(segments)):
        value = (fps >> np.uint64(a)) & np.uint64((1 << (b - a)) - 1)
        yield s, value, fps, True
        for rows, keys in _ball(value, b - a, radius // segments):
            yield s, keys, fps[rows], False


def near_links(fps: DataFrame, radius: int = 3, segments: int = 2) -> DataFrame:
    """Links (a, b), a > b, that connect exactly what fingerprints `fp` (distinct longs) at `radius` or fewer differing bits connect.

    Exact for every radius: two fingerprints within radius differ by radius // segments bits at most in some segment.
    """

    def probes(batches):
        for batch in batches:
            values = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for at in range(0, len(values), 4096):
                for s, key, fp, stored in _index_rows(values[at : at + 4096], segments, radius):
                    if len(key):
                        yield pa.RecordBatch.from_arrays(
                            [pa.array(np.full(len(key), s, np.int8)), pa.array(key.view(np.int64)), pa.array(fp.view(np.int64)), pa.array(np.full(len(key), stored))],
                            names=["seg", "key", "fp", "stored"],
                        )

    def match(batches):
        left: list[list[np.ndarray]] = []  # pieces of the run that may go on
        edges = _Edges()
        for batch in batches:
            rows = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(4)]
            if not len(rows[0]):
                continue
            cut = int(np.argmax((rows[0] == rows[0][-1]) & (rows[1] == rows[1][-1])))
            if cut or (left and (left[-1][0][-1], left[-1][1][-1]) != (rows[0][0], rows[1][0])):
                _runs(edges, *[np.concatenate(x) for x in zip(*left, [x[:cut] for x in rows], strict=True)], radius)
                left = []
            left.append([x[cut:] for x in rows])
            if edges.size > 1 << 18:
                edges.contract()
        if left:
            _runs(edges, *[np.concatenate(x) for x in zip(*left, strict=True)], radius)
        yield from edges.batches()

    tables = fps.select("fp").mapInArrow(trimmed(probes), "seg tinyint, key bigint, fp bigint, stored boolean")
    dealt = tables.repartition("seg", "key").sortWithinPartitions("seg", "key")
    return dealt.mapInArrow(trimmed(match), "a bigint, b bigint")


class _Edges:
    """The links found in a partition, contracted to a spanning forest now and then."""

    def __init__(self) -> None:
        self.parts: list[np.ndarray] = []
        self.size = 0

    def add(self, a: np.ndarray, b: np.ndarray) -> None:
        if len(a):
            self.parts.append(np.stack([a, b]))
            self.size += len(a)

    def contract(self) -> None:
        if self.parts:
            self.parts = [forest(*np.concatenate(self.parts, axis=1))]
            self.size = 0

    def batches(self):
        self.contract()
        for part in self.parts:
            for at in range(0, part.shape[1], 1 << 16):
                x = part[:, at : at + (1 << 16)]
                yield pa.RecordBatch.from_arrays([pa.array(x[0]), pa.array(x[1])], names=["a", "b"])


def _runs(edges: _Edges, seg, key, fp, stored, radius: int) -> None:
    """Verify the matches within each run of one (segment, key)."""
    starts = np.flatnonzero(np.r_[True, (seg[1:] != seg[:-1]) | (key[1:] != key[:-1])])
    sizes = np.diff(np.r_[starts, len(key)])
    owned = np.add.reduceat(stored.astype(np.int64), starts)
    two = starts[(sizes == 2) & (owned > 0)]
    a, b = fp[two], fp[two + 1]
    ok = (np.bitwise_count((a ^ b).view(np.uint64)) <= radius) & (a != b)
    edges.add(np.maximum(a, b)[ok], np.minimum(a, b)[ok])
    for at, n in zip(starts[(sizes > 2) & (owned > 0)].tolist(), sizes[(sizes > 2) & (owned > 0)].tolist(), strict=True):
        own = fp[at : at + n][stored[at : at + n]]
        edges_in(edges, np.unique(fp[at : at + n]), np.unique(own), radius, 0, BITS)


def edges_in(edges: _Edges, members: np.ndarray, own: np.ndarray, radius: int, low: int, high: int) -> None:
    """Links between `own` and `members`. Large sets are indexed again on halves of their bits low..high rather than compared all with all."""
    if len(members) * len(own) <= 1 << 16 or high - low <= 8:
        step = max(1, (1 << 20) // max(1, len(members)))
        for at in range(0, len(own), step):
            part = own[at : at + step]
            near = np.bitwise_count((part[:, None] ^ members[None, :]).view(np.uint64)) <= radius
            i, j = np.nonzero(near & (part[:, None] > members[None, :]))
            k, m = np.nonzero(near & (part[:, None] < members[None, :]))
            edges.add(np.r_[part[i], members[m]], np.r_[members[j], part[k]])
            if edges.size > 1 << 18:
                edges.contract()
        return
    values, mid = members.view(np.uint64), (low + high) // 2
    is_own = np.isin(members, own)
    for a, b, free in ((low, mid, (mid, high)), (mid, high, (low, mid))):
        part = (values >> np.uint64(a)) & np.uint64((1 << (b - a)) - 1)
        rows, keys = [np.arange(len(members))], [part]
        for r, k in _ball(part, b - a, max(1, radius // 2)):
            rows.append(r)
            keys.append(k)
        first = np.r_[np.ones(len(members), bool), np.zeros(sum(map(len, rows[1:])), bool)]
        rows, keys = np.concatenate(rows), np.concatenate(keys)
        order = np.argsort(keys, kind="stable")
        rows, keys, first = rows[order], keys[order], first[order]
        starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        ends = np.r_[starts[1:], len(keys)]
        held = np.add.reduceat(first.astype(np.int64), starts)
        some = np.add.reduceat(is_own[rows].astype(np.int64), starts)
        for s, e in zip(starts[(ends - starts > 1) & (held > 0) & (some > 0)].tolist(), ends[(ends - starts > 1) & (held > 0) & (some > 0)].tolist(), strict=True):
            inside = rows[s:e]
            sub = np.unique(members[inside])
            edges_in(edges, sub, np.unique(members[inside[is_own[inside]]]), radius, *free)


def near_duplicate_classes(
    docs: DataFrame, shingle: int = 5, radius: int = 3, segments: int = 2, seed: int = 42, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """(doc_id, fingerprint long, component_id): the smallest id reachable over links of `radius` or fewer differing bits.

    Equal fingerprints link, those of blank texts (0) included. A null id is never a component's id unless all its ids are null.
    Repeated rows stay, a row each. An empty table gives an empty result.
    """
    slim = with_fingerprint(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("_text")), shingle, seed, "_text").drop("_text")
    slim = materialise(slim, "fingerprints")
    firsts = materialise(slim.groupBy(F.col("fingerprint").alias("fp")).agg(F.min("doc_id").alias("first")), "distinct-fingerprints")
    linked = connected_components(near_links(firsts, radius, segments))
    members = firsts.join(linked, firsts["fp"] == linked["node"], "left").select("fp", "first", F.coalesce("component", "fp").alias("c"))
    # Only fingerprints that have links need a second look; the rest are their own class.
    multi = members.join(linked.select(F.col("component").alias("c")).distinct(), "c", "left_semi")
    smallest = multi.groupBy("c").agg(F.min("first").alias("component_id"))
    table = members.join(smallest, "c", "left").select("fp", F.coalesce("component_id", "first").alias("component_id"))
    return slim.join(table, slim["fingerprint"] == table["fp"]).select("doc_id", "fingerprint", "component_id")


def _signs(words: list[bytes], tables: int) -> list[int]:
    """`tables` fingerprints of the set of words; each takes its own bits of the words' hashes. No words: 0."""
    distinct = set(words)
    if not distinct:
        return [0] * tables
    parts = [b"".join([xxhash.xxh3_128_digest(w, seed) for w in distinct]) for seed in range((tables + 1) // 2)]
    bits = np.concatenate([np.frombuffer(p, np.uint8).reshape(-1, 16) for p in parts], axis=1)[:, : 8 * tables]
    counts = np.unpackbits(bits, axis=1).sum(axis=0, dtype=np.int64)
    return np.packbits(counts * 2 > len(distinct)).view(np.int64).tolist()


_MIX = np.uint64(0x9E3779B97F4A7C15)


def _shingles(words: list[bytes], shingle: int) -> np.ndarray:
    """The sorted 64-bit hashes of the set of shingles; fewer words than a shingle are one shingle of them all."""
    if not words:
        return np.zeros(0, np.int64)
    k = min(shingle, len(words))
    n = len(words) - k + 1
    each = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    h = np.full(n, k, np.uint64)
    for i in range(k):
        h = (h ^ each[i : n + i]) * _MIX
        h ^= h >> np.uint64(32)
    return np.unique(h.view(np.int64))


def _node(hashes: np.ndarray) -> int:
    """The hash of a whole set of shingles: documents of one set are one node."""
    return int(np.uint64(xxhash.xxh3_64_intdigest(hashes.tobytes())).view(np.int64))


def _words_of(batch: pa.RecordBatch) -> list[list[bytes]]:
    return [(t or b"").translate(LOWER).split() for t in texts_of(batch, "_text")]


def _prefix(hashes: np.ndarray, similarity: float, often: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The first shingles by count (of those in `often`, sorted) and hash: two sets that are alike to `similarity` share one of them."""
    take = len(hashes) - math.ceil(similarity * len(hashes) - 1e-9) + 1
    if len(often):
        at = np.minimum(np.searchsorted(often, hashes), len(often) - 1)
        rank = np.where(often[at] == hashes, counts[at], 0)
        if rank.any():
            return hashes[np.argsort(rank, kind="stable")[:take]]
    return hashes[:take]


def _frequent(slim: DataFrame, shingle: int, part: int = 32, most: int = 200_000) -> tuple[np.ndarray, np.ndarray]:
    """(sorted hashes, counts) of at most `most` shingles frequent in one document of `part`. They only set the order of prefixes, which any order leaves complete."""

    def work(batches):
        for batch in batches:
            for x in sliced(batch):
                sets = [_shingles(w, shingle) for w in _words_of(x)]
                if sets:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(sets))], names=["h"])

    few = slim.where(F.pmod(F.xxhash64("doc_id"), F.lit(part)) == 0).select("_text")
    rows = few.mapInArrow(trimmed(work), "h bigint").groupBy("h").count().where("count > 2").orderBy(F.desc("count"), "h").limit(most).toPandas()
    rows = rows.sort_values("h")
    return rows["h"].to_numpy(np.int64), rows["count"].to_numpy(np.int64)


_SHARED = "token bigint, node bigint, n int, pos int, l_node bigint, l_n int, l_pos int"


def _shared(batches):
    """Of rows (token, node, n, pos) sorted by token and document: those of tokens that several nodes have, each beside the token's first row."""
    held = None
    for batch in batches:
        rows = [c.to_numpy(zero_copy_only=False) for c in batch.columns[:4]]
        if not len(rows[0]):
            continue
        if held is not None:
            rows = [np.r_[h, x] for h, x in zip(held, rows, strict=True)]
        token, node = rows[0], rows[1]
        lead = np.maximum.accumulate(np.where(np.r_[True, token[1:] != token[:-1]], np.arange(len(token)), 0))
        held = [x[lead[-1]] for x in rows]
        other = np.flatnonzero(node != node[lead])
        if len(other):
            order = other[np.lexsort((node[other], token[other]))]  # copies of one node count once
            order = order[np.r_[True, (token[order[1:]] != token[order[:-1]]) | (node[order[1:]] != node[order[:-1]])]]
            pick = np.r_[np.unique(lead[order]), order]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (*(x[pick] for x in rows), *(x[lead[pick]] for x in rows[1:]))], names=_SHARED.replace(",", "").split()[::2])


def _may_be_alike(n: str, pos: str, m: str, at: str, similarity: float) -> F.Column:
    """Whether sets of n and m shingles whose first common one stands at these places can be alike to `similarity`: a bound without exceptions."""
    rest = F.lit(1) + F.least(F.col(n) - F.col(pos), F.col(m) - F.col(at)) - 1
    return rest >= F.lit(similarity / (1 + similarity)) * (F.col(n) + F.col(m)) - 1e-6


def _outline(hashes: np.ndarray) -> bytes:
    """A bitmap of a set of shingles, of four to eight bits a shingle: what two outlines do not share, the sets do not."""
    bits = max(64, 1 << math.ceil(math.log2(4 * max(1, len(hashes)))))
    out = np.zeros(bits, np.uint8)
    out[hashes.view(np.uint64) & np.uint64(bits - 1)] = 1
    return np.packbits(out).tobytes()


def _may_match(u: bytes, n: int, v: bytes, m: int, similarity: float) -> bool:
    """Whether sets of n and m shingles with these outlines can be alike to `similarity`. Common shingles take common bits; each set has as many shingles besides as bits are short of its size."""
    a, b = np.frombuffer(u, np.uint8), np.frombuffer(v, np.uint8)
    if len(a) != len(b):  # the longer one is folded: its low bits number its places
        big, size = (a, len(b)) if len(a) > len(b) else (b, len(a))
        folded = np.bitwise_or.reduce(big.reshape(-1, size), axis=0)
        a, b = (folded, b) if len(a) > len(b) else (a, folded)
    both, short = int(np.bitwise_count(a & b).sum()), min(n - int(np.bitwise_count(a).sum()), m - int(np.bitwise_count(b).sum()))
    return both + short >= similarity / (1 + similarity) * (n + m) - 1e-6


def _outlined(pairs: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) of nodes whose outlines do not rule out that they are alike."""

    def work(batches):
        for batch in batches:
            for x in sliced(batch):
                u, n, v, m = (x.column(i).to_pylist() for i in range(2, 6))
                pick = pa.array([_may_match(*row, similarity) for row in zip(u, n, v, m, strict=True)], pa.bool_())
                yield pa.RecordBatch.from_arrays([x.column(0).filter(pick), x.column(1).filter(pick)], names=["a", "b"])

    first, second = (nodes.select(F.col("node").alias(f"_{c}"), F.col("outline").alias(f"{c}_outline"), F.col("n").alias(f"{c}_n")) for c in "ab")
    met = pairs.join(first, F.col("a") == F.col("_a")).join(second, F.col("b") == F.col("_b")).select("a", "b", "a_outline", "a_n", "b_outline", "b_n")
    return met.mapInArrow(trimmed(work), "a bigint, b bigint")


def _bits_of(ids: DataFrame, most: int = 1 << 28) -> np.ndarray:
    """A bitmap with a bit of each row's hash `p`, of `most` bits at most; others' bits may be set too."""
    bits = min(max(1 << 19, 1 << math.ceil(math.log2(8 * max(1, ids.count())))), most)

    def piece(t: pa.Table) -> pa.Table:
        out = np.zeros(1 << 16, np.uint8)
        at = t["at"].to_numpy()
        np.bitwise_or.at(out, at >> 3, (1 << (at & 7)).astype(np.uint8))
        return pa.table({"piece": t["piece"][:1], "bits": pa.array([out.tobytes()], pa.binary())})

    place = ids.select(F.col("p").bitwiseAND(F.lit(bits - 1)).alias("p")).distinct()
    made = place.select(F.shiftright("p", 19).alias("piece"), F.col("p").bitwiseAND(F.lit((1 << 19) - 1)).alias("at"))
    out = np.zeros(bits // 8, np.uint8)
    got = made.groupBy("piece").applyInArrow(piece, "piece bigint, bits binary").toArrow()  # bits / 8 bytes in all at most
    for at, bits in zip(got["piece"].to_pylist(), got["bits"].to_pylist(), strict=True):
        out[at << 16 : (at + 1) << 16] = np.frombuffer(bits, np.uint8)
    return out


def _confirmed(pairs: DataFrame, nodes: DataFrame, slim: DataFrame, similarity: float, shingle: int) -> DataFrame:
    """(a, b, similarity, first_a, first_b) of the pairs of nodes whose complete sets of shingles, read from the first document of each, are alike to `similarity`."""
    ends = pairs.select(F.col("a").alias("_end")).union(pairs.select("b")).distinct()
    ends = materialise(ends.join(nodes, F.col("_end") == F.col("node")).select("node", "first"), "ends")
    held = slim.sparkSession.sparkContext.broadcast(_bits_of(ends.select(F.xxhash64("first").alias("p"))).tobytes())

    def sets(batches):
        bits = np.frombuffer(held.value, np.uint8)
        for batch in batches:
            at = batch.column(0).to_numpy(zero_copy_only=False) & (len(bits) * 8 - 1)
            wanted = pa.array(np.flatnonzero(bits[at >> 3] >> (at & 7).astype(np.uint8) & 1))
            for x in sliced(batch.take(wanted)):
                found = {_node(h): h for h in (_shingles(words, shingle) for words in _words_of(x))}
                yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.int64()), pa.array(list(found.values()), pa.list_(pa.int64()))], names=["node", "hashes"])

    def compare(batches):
        for batch in batches:
            for x in sliced(batch):
                got = []
                for u, v in zip(x.column(2), x.column(3), strict=True):
                    u, v = u.values.to_numpy(), v.values.to_numpy()
                    both = len(np.intersect1d(u, v, assume_unique=True))
                    got.append(both / max(1, len(u) + len(v) - both))
                pick = pa.array(np.flatnonzero(np.array(got) >= similarity))
                yield pa.RecordBatch.from_arrays([x.column(0).take(pick), x.column(1).take(pick), pa.array(got, pa.float64()).take(pick)], names=["a", "b", "similarity"])

    made = slim.select(F.xxhash64("doc_id").alias("_p"), "_text").mapInArrow(trimmed(sets), "node bigint, hashes array<bigint>")
    made = made.join(ends.select(F.col("node").alias("_end")), F.col("node") == F.col("_end"), "left_semi").groupBy("node").agg(F.first("hashes").alias("hashes"))
    made = materialise(made, "shingle-sets")  # so that the joins below are split where a node has many pairs
    first, second = (made.select(F.col("node").alias(f"_{c}"), F.col("hashes").alias(f"_{c}s")) for c in "ab")
    met = pairs.join(first, F.col("a") == F.col("_a")).join(second, F.col("b") == F.col("_b")).select("a", "b", "_as", "_bs")
    same = materialise(met.mapInArrow(trimmed(compare), "a bigint, b bigint, similarity double"), "alike")
    one, two = (ends.select(F.col("node").alias(f"_{c}"), F.col("first").alias(f"first_{c}")) for c in "ab")
    out = materialise(same.join(one, F.col("a") == F.col("_a")).join(two, F.col("b") == F.col("_b")).select("a", "b", "similarity", "first_a", "first_b"), "near-copies")
    for t in (made, same, ends):
        discard(t)
    return out


def _class_pairs(nodes: DataFrame, radius: int, segments: int, tables: int) -> DataFrame:
    """(a, b): each node and the one of the smallest id of each class of linked fingerprints that it is in. The fingerprints of all tables are one set, indexed and linked once."""
    each = nodes.select("first", F.col("node").alias("a"), F.explode(F.array_distinct(F.array(*[f"fp{t}" for t in range(tables)]))).alias("_fp"))
    distinct = materialise(each.groupBy(F.col("_fp").alias("fp")).count(), "distinct-fingerprints")
    linked = connected_components(near_links(distinct, radius, segments))
    # A class of more than one document: a fingerprint that is linked, or that several have.
    classes = distinct.join(linked, distinct["fp"] == linked["node"], "left").where("count > 1 or component is not null").select("fp", F.coalesce("component", "fp").alias("c"))
    classes = materialise(classes, "classes")  # a fingerprint that many documents have is split in the join below
    member = materialise(each.join(classes, F.col("_fp") == F.col("fp")).select("first", "a", "c").distinct(), "members")
    leaders = materialise(member.groupBy("c").agg(F.min(F.struct("first", "a")).alias("lead")).select(F.col("c").alias("_c"), F.col("lead.a").alias("b")), "leaders")
    out = materialise(member.join(leaders, F.col("c") == F.col("_c")).where("a != b").select("a", "b").distinct(), "class-pairs")
    for t in (distinct, linked, classes, member, leaders):
        discard(t)
    return out


def near_copies(
    docs: DataFrame,
    similarity: float = 0.8,
    shingle: int = 5,
    radius: int = 3,
    segments: int = 2,
    tables: int = 3,
    id_col: str = "doc_id",
    text_col: str = "text",
    max_filter_bits: int = 1 << 28,
) -> DataFrame:
    """(doc_id, kept_id, similarity) of every document whose word shingles are to `similarity` or more those of another, which has the smaller id and stays or is itself listed.

    Documents of one set of shingles are one node. Nodes first meet the one of the smallest id of their classes by `tables` SimHash fingerprints of their sets of words, and the
    first one with each shingle of their prefix; those that are alike to none of smaller id among these then meet all others of smaller ids that share a shingle of the prefix,
    which every pair alike to `similarity` does. Only shingles of prefixes that may be in several are shuffled; pairs that the bitmaps of their sets rule out go no further;
    all others are confirmed on their complete sets of shingles (64-bit hashes).
    Rows of null ids are never listed, blank texts are alike, and rows that repeat an id are not listed for each other.
    """

    def work(batch: pa.RecordBatch):
        words = _words_of(batch)
        signs = np.array([_signs(w, tables) for w in words], np.int64).reshape(-1, tables)
        sets = [_shingles(w, shingle) for w in words]
        out = {f"fp{t}": pa.array(signs[:, t]) for t in range(tables)}
        return out | {"node": pa.array([_node(h) for h in sets], pa.int64()), "n": pa.array([len(h) for h in sets], pa.int32()), "outline": pa.array([_outline(h) for h in sets], pa.binary())}

    slim = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("_text"))
    added = {f"fp{t}": T.LongType() for t in range(tables)} | {"node": T.LongType(), "n": T.IntegerType(), "outline": T.BinaryType()}
    pool = materialise(map_columns(slim, work, added).drop("_text"), "sketches")
    kept = ["n", "outline", *[f"fp{t}" for t in range(tables)]]
    nodes = materialise(pool.groupBy("node").agg(F.min("doc_id").alias("first"), *[F.first(c).alias(c) for c in kept]), "nodes")
    order = slim.sparkSession.sparkContext.broadcast(_frequent(slim, shingle))

    def prefixes(x: pa.RecordBatch, seen: set[int] | None = None) -> tuple[list[int], list[np.ndarray], list[int], list[np.ndarray]]:
        """Rows, sets, nodes and prefixes of a slice; of copies in what a task has `seen`, the first alone."""
        often, counts = order.value
        rows, sets, names, parts = [], [], [], []
        for i, words in enumerate(_words_of(x)):
            hashes = _shingles(words, shingle)
            node = _node(hashes)
            if len(hashes) and (seen is None or node not in seen):
                if seen is not None:
                    if len(seen) >= 1 << 20:
                        seen.clear()
                    seen.add(node)
                rows.append(i)
                sets.append(hashes)
                names.append(node)
                parts.append(_prefix(hashes, similarity, often, counts))
        return rows, sets, names, parts

    def counted(x: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        _, _, names, parts = prefixes(x)
        each = list(dict(zip(names, parts, strict=True)).values())  # copies count once a slice
        return np.unique(np.concatenate(each or [np.zeros(0, np.int64)]).view(np.uint64), return_counts=True)

    many = pool.agg(F.sum(F.floor((1 - similarity) * F.col("n")) + 1).alias("k")).first()["k"] or 0
    repeats = Repeats(slim.select("_text"), counted, many, max_bits=max_filter_bits)
    mask = repeats.mask()

    def tokens(batches):
        seen: set[int] = set()
        for batch in batches:
            for x in sliced(batch, 1 << 20):
                rows, sets, names, parts = prefixes(x, seen)
                if not rows:
                    continue
                sizes = np.array([len(p) for p in parts], np.int64)
                flat = np.concatenate(parts)
                pick = np.flatnonzero(mask(flat.view(np.uint64)))
                at = np.repeat(np.arange(len(rows)), sizes)[pick]
                n = np.array([len(h) for h in sets], np.int32)[at]
                pos = (np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)).astype(np.int32)[pick]
                yield pa.RecordBatch.from_arrays([pa.array(flat[pick]), pa.array(np.array(names, np.int64)[at]), pa.array(n), pa.array(pos), x.column(0).take(pa.array(np.array(rows)[at]))], names=["token", "node", "n", "pos", "doc_id"])

    kinds = T.StructType([T.StructField("token", T.LongType()), T.StructField("node", T.LongType()), T.StructField("n", T.IntegerType()), T.StructField("pos", T.IntegerType()), slim.schema["doc_id"]])
    dealt = repeats.keep(slim.mapInArrow(trimmed(tokens), kinds), "token").repartition("token").sortWithinPartitions("token", "doc_id")
    shared = materialise(dealt.mapInArrow(trimmed(_shared), _SHARED), "shared-shingles")
    repeats.discard()
    led = shared.where((F.col("node") != F.col("l_node")) & _may_be_alike("n", "pos", "l_n", "l_pos", similarity)).select(F.col("node").alias("a"), F.col("l_node").alias("b"))
    by_class = _class_pairs(nodes, radius, segments, tables)
    pairs = materialise(by_class.union(led).distinct(), "pairs")
    near = materialise(_outlined(pairs, nodes, similarity), "pairs")
    found = _confirmed(near, nodes, slim, similarity, shingle).where("first_a > first_b")

    # What no leader of smaller id caught meets all others that it may be alike to.
    firsts = nodes.select(F.col("node").alias("_n"), "first")
    left = shared.select("node").distinct().join(found.select(F.col("a").alias("node")).distinct(), "node", "left_anti").join(firsts, F.col("node") == F.col("_n")).drop("_n")
    left = materialise(left, "unlisted")
    rows = shared.dropDuplicates(["token", "node"]).select("token", "node", "n", "pos")
    mine = materialise(rows.join(left, "node").select("token", F.col("node").alias("a"), "n", "pos", F.col("first").alias("_mine")), "shared-shingles")
    others = materialise(rows.join(firsts, F.col("node") == F.col("_n")).select(F.col("token").alias("_t"), F.col("node").alias("b"), F.col("n").alias("m"), F.col("pos").alias("at"), "first"), "shared-shingles")
    more = mine.join(others, (F.col("token") == F.col("_t")) & (F.col("first") < F.col("_mine")) & _may_be_alike("n", "pos", "m", "at", similarity)).select("a", "b").distinct()
    more = materialise(more.join(pairs, ["a", "b"], "left_anti"), "pairs")
    rest = materialise(_outlined(more, nodes, similarity), "pairs")
    again = _confirmed(rest, nodes, slim, similarity, shingle).where("first_a > first_b")

    known = found.union(again).select(F.col("first_a").alias("doc_id"), F.col("first_b").alias("kept_id"), "similarity")
    copies = pool.select("doc_id", F.col("node").alias("_p")).join(firsts, F.col("_p") == F.col("_n")).where("doc_id > first")
    known = known.union(copies.select("doc_id", F.col("first").alias("kept_id"), F.lit(1.0).alias("similarity")))
    out = materialise(known.groupBy("doc_id").agg(F.min(F.struct("kept_id", "similarity")).alias("k")).select("doc_id", "k.kept_id", "k.similarity"), "near-copies")
    for t in (pool, nodes, shared, by_class, pairs, near, left, mine, others, more, rest):
        discard(t)
    return out


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """docs less the documents that near_copies lists. Rows alike in id and text fall to one; rows of null ids all stay."""
    name = fresh(docs, "_gone")
    gone = near_copies(docs, id_col=id_col, text_col=text_col, **options).select(F.col("doc_id").alias(name))
    left = docs.join(gone, docs[id_col] == F.col(name), "left_anti")
    twice = docs.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias(name)).agg(F.count("*").alias("_k")).where("_k > 1").select(name)
    if twice.isEmpty():
        return left
    once = left.join(twice, left[id_col] == F.col(name), "left_anti")
    again = left.join(twice, left[id_col] == F.col(name), "left_semi").dropDuplicates([id_col, text_col])
    return once.unionByName(again)


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """docs less all but the document of the smallest id of each class. Rows that repeat that id fall to one of them; rows of null ids stay only if no row of their class has an id."""
    classes = near_duplicate_classes(docs, id_col=id_col, **options)
    name = fresh(docs, "_gone")
    dropped = classes.where(~F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias(name)).distinct()
    left = docs.join(dropped, docs[id_col].eqNullSafe(F.col(name)), "left_anti")
    repeats = classes.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).groupBy("doc_id").count().where("count > 1")
    if repeats.isEmpty():
        return left
    # Rows that share an id: the identical ones, and those of one class, fall to one row.
    twice = repeats.select(F.col("doc_id").alias(name))
    once = left.join(twice, left[id_col].eqNullSafe(F.col(name)), "left_anti")
    again = left.join(twice, left[id_col].eqNullSafe(F.col(name)), "left_semi").dropDuplicates([id_col])
    return once.unionByName(again)
