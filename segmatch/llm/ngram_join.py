"""Jaccard join of word n-gram sets: a size-aware heavy-light join.

Equal sets are one *node*. Two nodes of sizes s and t link when they share at
least ``o(s, t)`` shingles, the least overlap that the similarity allows.

Small sets (up to a boundary) *enumerate their subsets* of each size o that some
partner may need. Two sets with a common o-subset, of sizes that need no more
than o, link: there is nothing to verify, and it suffices to link all members of
a subset's list to its smallest member.

Large sets are found by *scanning inverted lists*. Shingles are ordered with the
corpus's most frequent ones last; of two sets that link, each has one of the
other's shingles among its first ``s - o + 1``, so only these are listed. Members
of a list that fit in size are compared by parity sketches (512 bits, more for larger sets; two
sketches differ in no more bits than their sets in members), so hardly a pair is
left that does not link. In each list the pairs that remain are reduced to a
spanning forest, so a list of near copies costs edges in number of its members.
The components of all forests hold every link; their texts meet, each once, in a
task that verifies every pair not yet connected. Components too large for that
are verified edge by edge, and where an edge fails, all pairs between the parts
it leaves are. So no link between different components is lost.

The boundary between small and large is where the sum of both costs over the
histogram of set sizes is least; sets that small and large partners may both
have take part in both.

Edge cases: null and empty texts and texts without words have the empty set and
link with nothing; a null id never is a component's id unless it has no other;
repeated ids and repeated rows are rows of their own; an empty table gives an
empty result; other columns aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from math import comb
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .bytekit import mix64, shingle_sets
from .common import join_totals, prepare, shuffle_parts, stage, trimmed, whole_row
from .components import connected_components

_U = np.uint64
_LAST = (1 << 63) - 1
SKETCH_BITS = 512
#: Shingles in more than this share of a task's documents are candidates for the end of the order; so many are kept.
FREQUENT_SHARE = 0.004
FREQUENT = 1 << 16
#: Cost of a list entry of a large set, in units of a subset of a small one.
LIST_COST = 12
#: Largest size that may count as small.
SMALL_MOST = 40
VERIFY_TOGETHER = 256
#: Components of pairs that may link are settled in one task up to so many nodes and bytes of text.
TOGETHER = 4096
TOGETHER_BYTES = 32 << 20
#: List entries for each bucket, and the fewest buckets.
BUCKET_POSTINGS = 1 << 20
BUCKETS = 64


class Similarity(NamedTuple):
    """Jaccard similarity of at least num / den."""

    num: int
    den: int

    def overlap(self, s: int, t: int) -> int:
        return -(-self.num * (s + t) // (self.num + self.den))

    def least(self, s: int) -> int:
        """Smallest partner of a set of size s, and the least overlap it ever needs."""
        return -(-self.num * s // self.den)

    def most(self, s: int) -> int:
        return self.den * s // self.num

    def prefix(self, s: int) -> int:
        return s - self.least(s) + 1 if s else 0

    def alone(self, s: int) -> bool:
        """Whether a set of size s links with equal sets only."""
        return all(self.overlap(s, t) > min(s, t) or (t == s and self.overlap(s, s) == s) for t in range(self.least(s), self.most(s) + 1))

    def size_class(self, s: int) -> int:
        """Sets up to a limit share a sketch size: the most that linked sets of that size may differ in fills a third of it."""
        differ = 2 * s * (self.den - self.num) / (self.den + self.num)
        k = 0
        while differ > 0.3 * SKETCH_BITS * 4**k:
            k += 1
        return k

    def linked(self, common: int, s: int, t: int) -> bool:
        return self.den * common >= self.num * (s + t - common)


@lru_cache(4096)
def subset_sizes(sim: Similarity, s: int) -> tuple[int, ...]:
    return tuple(sorted({sim.overlap(s, t) for t in range(sim.least(s), sim.most(s) + 1) if sim.overlap(s, t) <= min(s, t)}))


def subset_cost(sim: Similarity, s: int) -> int:
    return sum(comb(s, o) for o in subset_sizes(sim, s))


def choose_boundary(sim: Similarity, histogram: dict[int, int]) -> int:
    """The largest small size: least subsets of small sets plus list entries of those that may have large partners."""
    best, at = None, 0
    for x in range(SMALL_MOST + 1):
        small = sum(n * subset_cost(sim, s) for s, n in histogram.items() if s <= x and not sim.alone(s))
        large = sum(n * LIST_COST * sim.prefix(s) for s, n in histogram.items() if sim.most(s) > x and not sim.alone(s))
        if best is None or small + large < best:
            best, at = small + large, x
    return at


def subset_keys(hashes: np.ndarray, size: int) -> np.ndarray:
    """128-bit keys (n x 2) of all subsets of a size, each a sum over its members."""
    n = len(hashes)
    drop = n - size
    both = np.stack([mix64(hashes), mix64(hashes ^ _U(0x5851F42D4C957F2D))], axis=1)
    total = both.sum(axis=0, dtype=np.uint64)
    gone = np.zeros((1, 2), np.uint64)
    last = np.full(1, -1)
    for _ in range(drop):  # extend each choice by every later member
        counts = n - 1 - last
        row = np.repeat(np.arange(len(last)), counts)
        nxt = np.arange(len(row)) - np.repeat(np.cumsum(counts) - counts, counts) + last[row] + 1
        gone, last = gone[row] + both[nxt], nxt
    return mix64((total[None, :] - gone) + np.array([size], np.uint64) * _U(0x9E3779B97F4A7C15))


def sketch(hashes: np.ndarray, size_class: int = 0) -> np.ndarray:
    """Parity of the number of members in each of 512 cells, four times as many for each class."""
    bits = SKETCH_BITS * 4**size_class
    return np.packbits((np.bincount((hashes >> _U(9)).astype(np.int64) & (bits - 1), minlength=bits) & 1).astype(bool), bitorder="little")


def fold(drawn: np.ndarray, size_class: int) -> np.ndarray:
    """A sketch of a larger class as one of ``size_class``: cells that fall together add up."""
    size = SKETCH_BITS // 8 * 4**size_class
    return np.bitwise_xor.reduce(drawn.reshape(-1, size), axis=0)


def classes_of(sim: Similarity, n: int) -> list[int]:
    """The classes in which a set meets its partners: a pair meets in the class of its larger set."""
    return list(range(sim.size_class(n), sim.size_class(sim.most(n)) + 1))


def set_key(hashes: np.ndarray) -> bytes:
    n = _U(len(hashes))
    return np.array([mix64(hashes).sum(dtype=np.uint64) + n, mix64(hashes ^ _U(0xA0761D6478BD642F)).sum(dtype=np.uint64) ^ n], "<u8").tobytes()


# ---- signatures -----------------------------------------------------------------------------------------------------


def _frequent_task(width: int):
    def counted(sets: list[np.ndarray]) -> pa.RecordBatch:
        value, count = np.unique(np.concatenate(sets), return_counts=True)
        often = count >= max(8, FREQUENT_SHARE * len(sets))
        return pa.record_batch([pa.array(value[often].view(np.int64)), pa.array(count[often].astype(np.int64))], names=["token", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets: list[np.ndarray] = []
        for batch in batches:
            sets += [s for _, s in shingle_sets(batch.column("text"), width)]
            if len(sets) >= 2000:
                yield counted(sets)
                sets = []
        if sets:
            yield counted(sets)

    return trimmed(run)


def frequent_shingles(texts: DataFrame, width: int) -> np.ndarray:
    """Hashes of frequent shingles, sorted; at most ``FREQUENT``. They only order shingles, so any choice is right."""
    found = texts.select("text").mapInArrow(_frequent_task(width), "token long, n long").groupBy("token").agg(F.sum("n").alias("n"))
    top = found.orderBy(F.desc("n"), "token").limit(FREQUENT).select("token").toArrow()["token"].to_numpy()
    return np.sort(top.view(np.uint64)) if len(top) else np.zeros(0, np.uint64)


_SIGNED = pa.schema([("id", pa.int64()), ("doc", pa.int64()), ("th", pa.int64()), ("n", pa.int64()), ("sk", pa.binary()), ("prefix", pa.binary()), ("sketch", pa.binary()), ("small", pa.binary())])
_SIGNED_SQL = "id long, doc long, th long, n long, sk binary, prefix binary, sketch binary, small binary"


def _sign_task(sim: Similarity, width: int, frequent):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = frequent.value
        seen: set[bytes] = set()
        for batch in batches:
            out: list[list] = [[], [], [], [], []]
            if len(seen) > 100_000:
                seen = set()
            for _, s in shingle_sets(batch.column("text"), width):
                key = set_key(s)
                listed = drawn = whole = b""
                if len(s) and key not in seen and not sim.alone(len(s)):
                    seen.add(key)
                    late = last[np.minimum(np.searchsorted(last, s), len(last) - 1)] == s if len(last) else np.zeros(len(s), bool)
                    listed = np.concatenate([s[~late], s[late]])[: sim.prefix(len(s))].tobytes()
                    drawn = sketch(s, sim.size_class(sim.most(len(s)))).tobytes()
                    whole = s.tobytes() if len(s) <= SMALL_MOST else b""
                for column, value in zip(out, (len(s), key, listed, drawn, whole), strict=True):
                    column.append(value)
            columns = [batch.column("id"), batch.column("doc"), batch.column("th"), *out]
            yield pa.record_batch([c if isinstance(c, pa.Array) else pa.array(c, f.type) for c, f in zip(columns, _SIGNED, strict=True)], schema=_SIGNED)

    return trimmed(run)


# ---- small sets -----------------------------------------------------------------------------------------------------

_SUBSET = np.dtype([("k1", "<u8"), ("k2", "<u8"), ("node", "<i8"), ("n", "<i4"), ("o", "<i4")])
_DEALT = "bucket long, raw binary"
_EDGE = pa.schema([("bucket", pa.int64()), ("a", pa.int64()), ("b", pa.int64())])
_EDGE_SQL = "bucket long, a long, b long"


def _rows_by_bucket(records: np.ndarray, key: np.ndarray, buckets: int) -> pa.RecordBatch:
    bucket = (key % _U(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    ranked = bucket[order]
    cut = np.concatenate([[0], np.flatnonzero(np.diff(ranked)) + 1, [len(order)]]) if len(order) else np.zeros(1, int)
    raw = records[order]
    return pa.record_batch([pa.array(ranked[cut[:-1]], pa.int64()), pa.array([raw[a:b].tobytes() for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)], pa.binary())], names=["bucket", "raw"])


def _subset_task(sim: Similarity, buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = []
            for node, raw in zip(batch.column("node").to_pylist(), batch.column("small").to_pylist(), strict=True):
                s = np.frombuffer(raw, "<u8")
                for o in subset_sizes(sim, len(s)):
                    keys = subset_keys(s, o)
                    rec = np.zeros(len(keys), _SUBSET)
                    rec["k1"], rec["k2"], rec["node"], rec["n"], rec["o"] = keys[:, 0], keys[:, 1], node, len(s), o
                    parts.append(rec)
            if parts:
                every = np.concatenate(parts)
                yield _rows_by_bucket(every, every["k1"], buckets)

    return run


def _subset_links(sim: Similarity):
    def run(table: pa.Table) -> pa.Table:
        rec = np.frombuffer(b"".join(table["raw"].to_pylist()), _SUBSET)
        rec = rec[np.lexsort((rec["node"], rec["n"], rec["k2"], rec["k1"]))]
        new = np.ones(len(rec), bool)
        new[1:] = (rec["k1"][1:] != rec["k1"][:-1]) | (rec["k2"][1:] != rec["k2"][:-1])
        lead = rec[np.flatnonzero(new)][np.cumsum(new) - 1]
        # the least overlap of sizes s and t is at most o just when num (s + t) <= (num + den) o
        fits = ~new & (rec["node"] != lead["node"]) & (sim.num * (rec["n"] + lead["n"]) <= (sim.num + sim.den) * rec["o"])
        pairs = np.unique(np.stack([lead["node"][fits], rec["node"][fits]], axis=1), axis=0) if fits.any() else np.zeros((0, 2), np.int64)
        return pa.table([np.zeros(len(pairs), np.int64), pairs[:, 0], pairs[:, 1]], schema=_EDGE)

    return run


# ---- inverted lists -------------------------------------------------------------------------------------------------

_ENTRY = np.dtype([("token", "<u8"), ("node", "<i8"), ("n", "<i4")])
#: Buckets of a class have these low bits.
_CLASS = 16


def _class_buckets(buckets: int, size_class: int) -> int:
    return max(16, buckets >> size_class)


def _class_bucket(token: np.ndarray, buckets: int, size_class: int) -> np.ndarray:
    return (token % _U(_class_buckets(buckets, size_class))).astype(np.int64) * _CLASS + size_class


def _split(bucket: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """Rows of each bucket."""
    order = np.argsort(bucket, kind="stable")
    cut = np.flatnonzero(np.diff(bucket[order])) + 1
    for rows in np.split(order, cut) if len(order) else ():
        yield int(bucket[rows[0]]), rows


def _entry_task(sim: Similarity, buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], []]
            lists = [np.frombuffer(raw, "<u8") for raw in batch.column("prefix").to_pylist()]
            node, n = batch.column("node").to_numpy(), batch.column("n").to_numpy()
            member = [classes_of(sim, int(x)) for x in n]
            for k in sorted({c for m in member for c in m}):
                rows = [i for i, m in enumerate(member) if k in m]
                size = [len(lists[i]) for i in rows]
                rec = np.zeros(sum(size), _ENTRY)
                rec["token"] = np.concatenate([lists[i] for i in rows])
                rec["node"], rec["n"] = np.repeat(node[rows], size), np.repeat(n[rows], size)
                for b, at in _split(_class_bucket(rec["token"], buckets, k)):
                    out[0].append(b)
                    out[1].append(rec[at].tobytes())
            yield pa.record_batch([pa.array(out[0], pa.int64()), pa.array(out[1], pa.binary())], names=["bucket", "raw"])

    return trimmed(run)


def _with_partner(sim: Similarity):
    """Entries whose list has another node of a size that may link; one row for each node."""

    def run(table: pa.Table) -> pa.Table:
        rec = np.frombuffer(b"".join(table["raw"].to_pylist()), _ENTRY)
        rec = rec[np.lexsort((rec["node"], rec["n"], rec["token"]))]
        near = (rec["token"][1:] == rec["token"][:-1]) & (sim.den * rec["n"][:-1].astype(np.int64) >= sim.num * rec["n"][1:].astype(np.int64))
        keep = np.zeros(len(rec), bool)
        keep[1:] |= near
        keep[:-1] |= near
        rec = rec[keep]
        rec = rec[np.argsort(rec["node"], kind="stable")]
        new = np.ones(len(rec), bool)
        new[1:] = rec["node"][1:] != rec["node"][:-1]
        cut = np.append(np.flatnonzero(new), len(rec)).tolist()
        raw = np.ascontiguousarray(rec["token"]).tobytes()
        return pa.table([pa.array(rec["node"][new], pa.int64()), pa.array([raw[8 * a : 8 * b] for a, b in zip(cut[:-1], cut[1:], strict=True)], pa.binary())], names=["node", "tokens"])

    return trimmed(run)


def _pack(token: np.ndarray, which: np.ndarray, node: np.ndarray, n: np.ndarray, drawn: np.ndarray) -> bytes:
    """Entries (token, number of the node) and the nodes, each once, with their sketches."""
    head = np.array([len(token), len(node)], "<i8")
    return b"".join(x.tobytes() for x in (head, token.astype("<u8"), which.astype("<u4"), node.astype("<i8"), n.astype("<i4"), np.ascontiguousarray(drawn)))


def _unpack(raw: bytes | memoryview, width: int) -> tuple[np.ndarray, ...]:
    entries, nodes = np.frombuffer(raw, "<i8", 2).tolist()
    out, at = [], 16
    for kind, size in (("<u8", entries), ("<u4", entries), ("<i8", nodes), ("<i4", nodes), ("u1", nodes * width)):
        out.append(np.frombuffer(raw, kind, size, at))
        at += out[-1].nbytes
    return *out[:4], out[4].reshape(nodes, width)


def _draw_task(sim: Similarity, buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], []]
            lists = [np.unique(np.frombuffer(b"".join(parts), "<u8")) for parts in batch.column("tokens").to_pylist()]
            node, n = batch.column("node").to_numpy(), batch.column("n").to_numpy()
            drawn = [np.frombuffer(x, "u1") for x in batch.column("sketch").to_pylist()]
            member = [classes_of(sim, int(x)) for x in n]
            for k in sorted({c for m in member for c in m}):
                rows = np.array([i for i, m in enumerate(member) if k in m])
                folded = np.array([fold(drawn[i], k) for i in rows])
                token = np.concatenate([lists[i] for i in rows])
                row = np.repeat(np.arange(len(rows)), [len(lists[i]) for i in rows])
                for b, at in _split(_class_bucket(token, buckets, k)):
                    used, which = np.unique(row[at], return_inverse=True)
                    out[0].append(b)
                    out[1].append(_pack(token[at], which, node[rows[used]], n[rows[used]], folded[used]))
            yield pa.record_batch([pa.array(out[0], pa.int64()), pa.array(out[1], pa.binary())], names=["bucket", "raw"])

    return trimmed(run)


def _width(bucket: int) -> int:
    return SKETCH_BITS // 8 * 4 ** (bucket % _CLASS)


def _gather(table: pa.Table) -> pa.Table:
    """All parts of a bucket as one, its lists in order."""
    bucket = table["bucket"][0].as_py()
    parts = [_unpack(raw, _width(bucket)) for raw in table["raw"].to_pylist()]
    shift = np.cumsum([0, *[len(p[2]) for p in parts]])
    token, node, n, drawn = (np.concatenate([p[c] for p in parts]) for c in (0, 2, 3, 4))
    which = np.concatenate([p[1].astype(np.int64) + s for p, s in zip(parts, shift, strict=False)])
    order = np.lexsort((node[which], n[which], token))
    return pa.table([pa.array([bucket], pa.int64()), pa.array([_pack(token[order], which[order], node, n, drawn)], pa.binary())], names=["bucket", "raw"])


def _near(sim: Similarity, n: np.ndarray, words: np.ndarray, i: int, others: np.ndarray) -> np.ndarray:
    """Those of ``others`` (positions) that may link with ``i`` by size and sketch."""
    s, t = int(n[i]), n[others]
    # linked sets differ in at most (s + t) (den - num) / (den + num) members
    differ = np.bitwise_count(words[others] ^ words[i]).sum(axis=1, dtype=np.int64)
    fits = (sim.den * np.minimum(s, t) >= sim.num * np.maximum(s, t)) & (differ * (sim.den + sim.num) <= (s + t) * (sim.den - sim.num))
    return others[fits]


def _lists(bucket: int, raw) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Nodes, sizes and sketches (as words) of each list of a bucket; lists of the same nodes once."""
    token, which, node, n, drawn = _unpack(raw, _width(bucket))
    words = np.ascontiguousarray(drawn).view("<u8")
    cut = np.concatenate([[0], np.flatnonzero(token[1:] != token[:-1]) + 1, [len(token)]])
    seen: set[bytes] = set()
    for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
        if b - a > 1:
            rows = which[a:b]
            if (key := rows.tobytes()) not in seen:
                seen.add(key)
                yield node[rows], n[rows].astype(np.int64), words[rows]


def forest(sim: Similarity, n: np.ndarray, words: np.ndarray) -> list[tuple[int, int]]:
    """Edges (positions) of a spanning forest of the pairs that may link, found breadth first from the smallest."""
    left = np.arange(len(n))
    edges: list[tuple[int, int]] = []
    while len(left):
        queue, left = [int(left[0])], left[1:]
        while queue and len(left):
            i = queue.pop(0)
            lo, hi = np.searchsorted(n[left], [sim.least(int(n[i])), sim.most(int(n[i])) + 1])
            got = _near(sim, n, words, i, left[lo:hi])
            if len(got):
                edges += [(i, int(j)) for j in got]
                queue += got.tolist()
                left = left[~np.isin(left, got, assume_unique=True)]
    return edges


def _forest_task(sim: Similarity):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for bucket, raw in zip(batch.column("bucket").to_pylist(), batch.column("raw"), strict=True):
                found: set[tuple[int, int]] = set()
                for node, n, words in _lists(bucket, raw.as_buffer()):
                    found.update((int(node[i]), int(node[j])) for i, j in forest(sim, n, words))
                if found:
                    a, b = zip(*sorted(found), strict=True)
                    yield pa.record_batch([[bucket] * len(a), a, b], schema=_EDGE)

    return trimmed(run)


def _rest_task(sim: Similarity):
    """Pairs between the parts that failed edges leave, but for those edges."""

    def run(lists: pa.Table, failed: pa.Table) -> pa.Table:
        out: set[tuple[int, int]] = set()
        gone = set(zip(failed["a"].to_pylist(), failed["b"].to_pylist(), strict=True))
        for bucket, raw in zip(lists["bucket"].to_pylist(), lists["raw"], strict=True):
            if not gone:
                break
            for node, n, words in _lists(bucket, raw.as_buffer()):
                edges = forest(sim, n, words)
                tree, whole = np.arange(len(n)), np.arange(len(n))
                broken = set()
                for i, j in edges:  # breadth first: i is placed before j
                    whole[j] = whole[i]
                    if (int(node[i]), int(node[j])) in gone:
                        broken.add(int(whole[i]))
                    else:
                        tree[j] = tree[i]
                for root in broken:
                    members = np.flatnonzero(whole == root)
                    for at, i in enumerate(members.tolist()):
                        others = members[at + 1 :]
                        others = others[tree[others] != tree[i]]
                        for j in _near(sim, n, words, i, others).tolist() if len(others) else ():
                            pair = (int(node[i]), int(node[j]))
                            if pair not in gone and (pair[1], pair[0]) not in gone:
                                out.add(pair)
        a, b = zip(*sorted(out), strict=True) if out else ((), ())
        return pa.table([np.zeros(len(a), np.int64), np.array(a, np.int64), np.array(b, np.int64)], schema=_EDGE)

    return run


# ---- verification ---------------------------------------------------------------------------------------------------


def _verify(sim: Similarity, width: int):
    def run(table: pa.Table) -> pa.Table:
        centre = table["a"][0].as_py()
        table = table.combine_chunks()
        node = table["node"].to_pylist()
        sets = {}
        for i, s in shingle_sets(table["text"], width):
            sets[node[i]] = s
        own = sets[centre]
        good = [sim.linked(len(np.intersect1d(own, sets[b], assume_unique=True)), len(own), len(sets[b])) for b in node]
        pairs = [(centre, b, ok) for b, ok in zip(node, good, strict=True) if b != centre]
        a, b, ok = zip(*pairs, strict=True) if pairs else ((), (), ())
        return pa.table([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(ok, pa.bool_())], names=["a", "b", "ok"])

    return run


def _settle(sim: Similarity, width: int):
    """Links that connect what is linked among the texts of one component: (node, its smallest linked node)."""

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        names = table["node"].to_pylist()
        rows = sorted(((len(x), names[i], x) for i, x in shingle_sets(table["text"], width)), key=lambda r: r[:2])
        n = np.array([r[0] for r in rows], np.int64)
        words = np.array([sketch(r[2], sim.size_class(int(n[-1]))) for r in rows]).view("<u8")
        part = np.arange(len(rows))
        for i in range(len(rows) - 1):
            upto = int(np.searchsorted(n, sim.most(int(n[i])), side="right"))
            others = np.arange(i + 1, upto)
            others = others[part[others] != part[i]]
            for j in _near(sim, n, words, i, others).tolist() if len(others) else ():
                if part[j] != part[i] and sim.linked(len(np.intersect1d(rows[i][2], rows[j][2], assume_unique=True)), int(n[i]), int(n[j])):
                    part[part == part[j]] = part[i]
        least: dict[int, int] = {}
        for p, r in zip(part.tolist(), rows, strict=True):
            least[p] = min(least.get(p, r[1]), r[1])
        out = [(r[1], least[p]) for p, r in zip(part.tolist(), rows, strict=True) if least[p] != r[1]]
        a, b = zip(*out, strict=True) if out else ((), ())
        return pa.table([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return run


def verified(pairs: DataFrame, texts: DataFrame, sim: Similarity, width: int) -> DataFrame:
    """(a, b, ok) for distinct pairs (a, b) of nodes; ``texts``: (node, text)."""
    salt = F.pmod(F.xxhash64("b"), F.ceil(F.col("k") / VERIFY_TOGETHER))
    dealt = pairs.join(pairs.groupBy("a").agg(F.count("*").alias("k")), "a").select("a", "b", salt.alias("salt"))
    ends = dealt.select("a", "salt", F.col("b").alias("node")).unionByName(dealt.select("a", "salt", F.col("a").alias("node")).distinct())
    return ends.join(texts, "node").groupBy("a", "salt").applyInArrow(_verify(sim, width), "a long, b long, ok boolean")


# ---- the join -------------------------------------------------------------------------------------------------------


def similar_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: tuple[int, int] = (80, 100)) -> DataFrame:
    """(id_col, n_shingles, component_id) for each row of ``docs``."""
    placed = _placed(docs, id_col, text_col, width, similarity)
    least = stage(placed.groupBy("root").agg(F.min("id").alias("component_id"), F.count("*").alias("k")), "least")
    return join_totals(placed.select("id", "n", "root"), least, "root", "k").select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: tuple[int, int] = (80, 100)) -> DataFrame:
    """The rows of ``docs`` but for all but one, of the smallest id, of each group of similar ones; rows without words stay."""
    placed = _placed(docs, id_col, text_col, width, similarity)
    first = placed.where("n > 0").groupBy("root").agg(F.min(F.struct("doc", "th")).alias("f")).select("f.*", F.lit(True).alias("worded"))
    empty = placed.where("n = 0").select("doc", "th", F.lit(False).alias("worded")).distinct()
    keyed = docs.select(whole_row(docs), F.coalesce(F.col(id_col).cast("long"), F.lit(_LAST)).alias("doc"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("th"))
    kept = keyed.join(first.unionByName(empty), ["doc", "th"])
    again = F.row_number().over(Window.partitionBy("doc", "th").orderBy(F.lit(0)))
    return kept.withColumn("again", again).where("not worded or again = 1").select("row.*")


def _placed(docs: DataFrame, id_col: str, text_col: str, width: int, similarity: tuple[int, int]) -> DataFrame:
    """(id, doc, th, n, root) of each row: its set's size and the smallest row number of its component."""
    spark = docs.sparkSession
    prepare(spark)
    sim = Similarity(*similarity)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = rows.select("id", F.coalesce("id", F.lit(_LAST)).alias("doc"), F.xxhash64("text").alias("th"), "text")
    frequent = spark.sparkContext.broadcast(frequent_shingles(rows, width))
    signed = stage(rows.select("id", "doc", "th", "text").mapInArrow(_sign_task(sim, width, frequent), _SIGNED_SQL).withColumn("uid", F.monotonically_increasing_id()), "signed")
    # a node is the first row of its set; in a task the first row of a set has its lists, and the smallest uid is such a row
    nodes = stage(signed.where("n > 0").groupBy("sk").agg(F.min("uid").alias("node"), F.count("*").alias("k")), "nodes")
    full = signed.where(F.octet_length("sketch") > 0).join(nodes.select(F.col("node").alias("uid")), "uid").withColumnRenamed("uid", "node")
    histogram = {r.s: r["count"] for r in full.groupBy(F.least("n", F.lit(4 * SMALL_MOST)).alias("s")).count().collect()}
    bound = choose_boundary(sim, histogram)
    postings = sum(c * sim.prefix(s) for s, c in histogram.items() if s < 4 * SMALL_MOST) + int(full.where(F.col("n") >= 4 * SMALL_MOST).agg(F.sum(F.octet_length("prefix"))).first()[0] or 0) // 8
    buckets = max(BUCKETS, shuffle_parts(spark), postings // BUCKET_POSTINGS + 1)

    small = full.where(F.col("n") <= bound).select("node", "small").mapInArrow(_subset_task(sim, buckets), _DEALT)
    links = small.groupBy("bucket").applyInArrow(_subset_links(sim), _EDGE_SQL).select("a", "b").distinct()

    large = full.where(F.floor(F.col("n") * sim.den / sim.num) > bound)
    entries = large.select("node", "n", "prefix").mapInArrow(_entry_task(sim, buckets), _DEALT)
    kept = entries.groupBy("bucket").applyInArrow(_with_partner(sim), "node long, tokens binary").groupBy("node").agg(F.collect_list("tokens").alias("tokens"))
    drawn = kept.join(large.select("node", "n", "sketch"), "node").mapInArrow(_draw_task(sim, buckets), _DEALT)
    lists = stage(drawn.groupBy("bucket").applyInArrow(trimmed(_gather), _DEALT), "lists")
    edges = stage(lists.mapInArrow(_forest_task(sim), _EDGE_SQL), "forest")
    pairs = stage(edges.select("a", "b").distinct(), "pairs")
    # pairs that link lie in one component of the pairs that may link, and most of these are small
    maybe = stage(connected_components(pairs), "maybe")
    where = full.select("node", "doc", "th").join(maybe, "node")
    one = rows.select("doc", "th", "text").join(where, ["doc", "th"]).select("root", "node", "text").dropDuplicates(["node"])
    texts = stage(one, "texts")
    size = texts.groupBy("root").agg(F.count("*").alias("k"), F.sum(F.octet_length("text")).alias("bytes"))
    size = stage(size.withColumn("big", (F.col("k") > TOGETHER) | (F.col("bytes") > TOGETHER_BYTES)), "size")
    settled = texts.join(size.where("not big").select("root"), "root").groupBy("root").applyInArrow(_settle(sim, width), "a long, b long")
    true = links.unionByName(settled)
    if size.where("big").limit(1).count():
        big = texts.join(size.where("big").select("root"), "root").select("node", "text")
        wide = pairs.join(big.select(F.col("node").alias("a")), "a")
        first = stage(verified(wide, big, sim, width), "verified")
        failed = edges.join(first.where("not ok"), ["a", "b"]).select("bucket", "a", "b")
        rest = lists.groupBy("bucket").cogroup(failed.groupBy("bucket")).applyInArrow(_rest_task(sim), _EDGE_SQL).select("a", "b").distinct()
        second = verified(stage(rest, "rest"), big, sim, width)
        true = true.unionByName(first.where("ok").select("a", "b")).unionByName(second.where("ok").select("a", "b"))
    roots = connected_components(true)

    # a node's rows take its root from the nodes, which are one row each, so that neither join meets a hot key
    found = stage(nodes.join(roots, "node", "left").select("sk", "k", F.coalesce("root", "node").alias("root")), "found")
    worded = join_totals(signed.where("n > 0").select("id", "doc", "th", "n", "sk"), found, "sk", "k")
    empty = signed.where("n = 0").withColumn("root", F.col("uid"))
    columns = ["id", "doc", "th", "n", "root"]
    return stage(worded.select(*columns).unionByName(empty.select(*columns)), "placed")
