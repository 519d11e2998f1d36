"""Removal of byte strings that an earlier document already has, by longest-previous-factor arrays.

A byte goes if a string of ``width`` bytes that covers it also starts in a
document with a smaller id. Whether a string occurs earlier is read off a
longest-previous-factor (LPF) array: in the order of the suffixes, the nearest
suffixes to either side that belong to an earlier document are the two longest
earlier matches (previous and next smaller values of the document's rank).

One suffix array of a corpus fits no task, so strings are first dealt out:

1. Every string of ``width`` bytes has an *anchor*, the ``GRAM`` bytes in it with
   the smallest hash (the leftmost of these). Equal strings have equal anchors,
   so only strings of one anchor need be compared. Runs of consecutive strings
   with the same anchor make one record, a sixteenth of the bytes or so.
   Whole texts that an earlier document has are set aside before, as copies.
2. Records of one anchor meet in a task, without text. Anchors of one document
   alone are done with: nothing repeats there. An anchor found in two documents
   of a task's input sends one record on, so a passage that a third of all
   documents share costs a record for each input task, not for each document.
3. The passages around the anchors left are read from their documents. Equal
   passages of one task are again reduced to that of the earliest document; the
   rest of them is marked at once. For each bucket of anchors, a suffix array
   over the strings of the passages, cut at ``width`` bytes, and its LPF array
   mark the strings that an earlier document has.
4. Marks go back to the documents, whose marked bytes are cut out.

Edge cases: a null text counts as empty; texts shorter than ``width`` stay; a
null id counts as later than all others, and rows of one id never remove each
other's bytes (they are told apart by a 64-bit hash of their texts); an empty
table gives an empty result; other columns aren't read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytekit import BYTE_CODE, Chunk, chunks, mix64, powers
from .common import join_totals, prepare, stage, trimmed

WIDTH = 50
GRAM = 20
#: A task passes records on when it holds so many.
FLUSH = 500_000
#: Bytes of text for each bucket of anchors, and the fewest buckets.
BUCKET_BYTES = 24 << 20
BUCKETS = 64
_U = np.uint64
_LAST = (1 << 63) - 1


# ---- suffix order ---------------------------------------------------------------------------------------------------


def smaller_neighbours(rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each position the nearest one before and after with a smaller value; -1 and n if none."""
    n = len(rank)

    def before(v: np.ndarray) -> np.ndarray:
        p = np.arange(-1, n - 1)
        active = np.flatnonzero((p >= 0) & (v[np.maximum(p, 0)] >= v))
        while active.size:  # a value that is not smaller hands on its own candidate
            p[active] = p[p[active]]
            q = p[active]
            active = active[(q >= 0) & (v[np.maximum(q, 0)] >= v[active])]
        return p

    return before(rank), n - 1 - before(rank[::-1])[::-1]


def common_prefixes(rows: np.ndarray) -> np.ndarray:
    """Length of the common prefix of each row of a byte matrix with the row before; 0 for the first."""
    out = np.zeros(len(rows), np.int64)
    if len(rows) > 1:
        differ = rows[1:] != rows[:-1]
        out[1:] = np.where(differ.any(axis=1), differ.argmax(axis=1), rows.shape[1])
    return out


def longest_previous_factors(strings: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """LPF of each string (rows of an n x width byte matrix, the suffixes cut at ``width``).

    The longest prefix that it shares with a string of smaller rank, up to ``width``.
    """
    n, width = strings.shape
    if n == 0:
        return np.zeros(0, np.int64)
    strings = np.ascontiguousarray(strings)
    words = np.zeros((n, -(-width // 8) * 8), np.uint8)
    words[:, :width] = strings
    keys = words.view(">u8").astype(np.uint64)
    order = np.lexsort((rank, *(keys[:, j] for j in range(keys.shape[1] - 1, -1, -1))))
    ranked = rank[order]
    lcp = common_prefixes(strings[order])
    previous, following = smaller_neighbours(ranked)
    best = np.zeros(n, np.int64)
    for side, lo, hi in ((previous >= 0, previous + 1, np.arange(n)), (following < n, np.arange(n) + 1, following)):
        at = np.flatnonzero(side)
        best[at] = np.maximum(best[at], _range_min(lcp, lo[at], hi[at]))
    out = np.empty(n, np.int64)
    out[order] = best
    return out


def _range_min(values: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Minimum of ``values[lo..hi]`` (both inclusive, lo <= hi) for each pair."""
    out = np.empty(len(lo), values.dtype)
    level = np.floor(np.log2(np.maximum(hi - lo + 1, 1))).astype(int) if len(lo) else np.zeros(0, int)
    table, size = values, 1
    for k in range(int(level.max()) + 1 if len(level) else 0):
        at = np.flatnonzero(level == k)
        out[at] = np.minimum(table[lo[at]], table[hi[at] - size + 1])
        if len(table) > size:
            table = np.minimum(table[:-size], table[size:])
        size *= 2
    return out


# ---- anchors --------------------------------------------------------------------------------------------------------


def anchors(chunk: Chunk, width: int = WIDTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, row, first string, number of strings) of each anchor of a chunk.

    A record stands for the strings that start at ``first .. first+number-1`` of
    its row; all have the same anchor.
    """
    none = (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64))
    data, off = chunk.data, chunk.offsets
    n = len(data)
    if n < width:
        return none
    p, q = powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(BYTE_CODE[data] * p[:n], out=total[1:])
    h = mix64((total[gram:] - total[:-gram]) * q[: n - gram + 1])
    bits = max(20, n.bit_length())
    low = _U((1 << bits) - 1)
    key = (h & ~low) | np.arange(len(h), dtype=np.uint64)
    span, have = width - gram + 1, 1
    least = key
    while have * 2 <= span:
        least = np.minimum(least[:-have], least[have:])
        have *= 2
    if have < span:
        least = np.minimum(least[: -(span - have)], least[span - have :])
    place = (least & low).astype(np.int64)
    whole = np.ones(len(place), bool)
    for b in off[1:-1].tolist():
        whole[max(0, b - width + 1) : b] = False
    starts = np.flatnonzero(whole)
    if not len(starts):
        return none
    mine = place[starts]
    new = np.ones(len(starts), bool)
    new[1:] = (mine[1:] != mine[:-1]) | (starts[1:] != starts[:-1] + 1)
    at = np.flatnonzero(new)
    first = starts[at]
    number = np.diff(np.append(at, len(starts)))
    row = np.searchsorted(off, first, side="right") - 1
    return h[mine[at]], row, first - off[row], number


class Records:
    """Anchor records gathered in a task: hash, document (key and text hash), first string, number of strings."""

    def __init__(self) -> None:
        self.parts: list[tuple[np.ndarray, ...]] = []
        self.size = 0

    def add(self, *columns: np.ndarray) -> None:
        self.parts.append(columns)
        self.size += len(columns[0])

    def take(self) -> list[np.ndarray]:
        out = [np.concatenate(c) for c in zip(*self.parts, strict=True)]
        self.parts, self.size = [], 0
        return out


def _planes(values: np.ndarray, size: int) -> bytes:
    """The ``size`` low bytes of whole numbers, byte by byte, so that small numbers compress well."""
    return np.ascontiguousarray(values.astype("<u8").view("u1").reshape(-1, 8)[:, :size].T).tobytes()


def _from_planes(raw: bytes, at: int, n: int, size: int) -> np.ndarray:
    wide = np.zeros((n, 8), "u1")
    wide[:, :size] = np.frombuffer(raw, "u1", n * size, at).reshape(size, n).T
    return wide.view("<u8")[:, 0]


def _squeezed(raw: bytes) -> bytes:
    """Records go over the shuffle compressed, since overlapping passages repeat much of each other."""
    return np.int64(len(raw)).tobytes() + pa.compress(raw, codec="zstd", asbytes=True)


def _spread(raw: bytes) -> bytes:
    return pa.decompress(raw[8:], int(np.frombuffer(raw, "<i8", 1)[0]), codec="zstd", asbytes=True)


def _write(columns: list[np.ndarray]) -> bytes:
    """Column after column; document keys once for each run of equal ones, and starts as steps from the one before.

    Of hashes six bytes are kept: they only bring strings together that are compared later.
    """
    h, doc, text, first, number, flag = columns
    new = np.ones(len(h), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (text[1:] != text[:-1]) | (first[1:] < first[:-1])
    step = first.astype(np.int64)
    step[1:] -= np.where(new[1:], 0, first[:-1])
    step_doc = np.diff(doc[new], prepend=0)
    parts = [_planes(h >> _U(16), 6), new.astype("u1").tobytes(), _planes(step_doc, 8), _planes(text[new], 8), _planes(step, 4), number.astype("u1").tobytes(), flag.astype("u1").tobytes()]
    return np.int64(len(h)).tobytes() + b"".join(parts)


def _load(raw: bytes) -> list[np.ndarray]:
    n = int(np.frombuffer(raw, "<i8", 1)[0])
    at = 8

    def take(kind: str, size: int) -> np.ndarray:
        nonlocal at
        out = np.frombuffer(raw, kind, size, at)
        at += out.nbytes
        return out

    h = _from_planes(raw, at, n, 6)
    at += 6 * n
    new = take("u1", n)
    run = np.cumsum(new) - 1
    docs = int(run[-1]) + 1 if n else 0
    doc = np.cumsum(_from_planes(raw, at, docs, 8).view(np.int64))
    at += 8 * docs
    text = _from_planes(raw, at, docs, 8).view(np.int64)
    at += 8 * docs
    step = _from_planes(raw, at, n, 4).astype(np.int64)
    at += 4 * n
    total = np.cumsum(step)
    lead = np.flatnonzero(new)
    first = total - (total[lead] - step[lead])[run] if n else total
    return [h, doc[run], text[run], first.astype(np.int32), take("u1", n), take("u1", n)]


def _bucket_of(h: np.ndarray, buckets: int) -> np.ndarray:
    return (h % _U(buckets)).astype(np.int64)


def _by_bucket(columns: list[np.ndarray], bucket: np.ndarray) -> Iterator[tuple[int, list[np.ndarray]]]:
    order = np.argsort(bucket, kind="stable")
    ranked = bucket[order]
    cut = np.flatnonzero(np.diff(ranked)) + 1
    for rows in np.split(order, cut) if len(order) else ():
        yield int(bucket[rows[0]]), [c[rows] for c in columns]


def shared_groups(h: np.ndarray, doc: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """In ``order`` (by hash, then document): the group of each row, and whether it has two documents."""
    hs, ds = h[order], doc[order]
    new = np.ones(len(hs), bool)
    new[1:] = hs[1:] != hs[:-1]
    group = np.cumsum(new) - 1
    starts = np.flatnonzero(new)
    last = np.append(starts[1:], len(hs)) - 1
    return group, ds[starts] != ds[last]


#: Flags of records: alone so far; shared, first of its task; shared, only passing through.
_ALONE, _FIRST, _THROUGH = 0, 1, 2
_DEALT = "bucket long, raw binary"


def _deal(records: Records, buckets: int, turn: int) -> Iterator[pa.RecordBatch]:
    h, doc, text, first, number = records.take()
    order = np.lexsort((doc, h))
    group, shared = shared_groups(h, doc, order)
    hs, ds = h[order], doc[order]
    lead = np.ones(len(hs), bool)
    lead[1:] = hs[1:] != hs[:-1]
    flag = np.zeros(len(h), np.uint8)
    flag[order] = np.where(shared[group], np.where(lead, _FIRST, _THROUGH), _ALONE)
    bucket = _bucket_of(h, buckets)
    bucket[flag == _THROUGH] = turn % buckets  # they meet nobody, so any bucket will do
    out: list[list] = [[], []]
    for b, rows in _by_bucket([h, doc, text, first, number, flag], bucket):
        out[0].append(b)
        out[1].append(_squeezed(_write(rows)))
    yield pa.record_batch([pa.array(out[0], pa.int64()), pa.array(out[1], pa.binary())], names=["bucket", "raw"])


def _anchor_task(buckets: int, width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        records, turn = Records(), 0
        for batch in batches:
            doc, text = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("doc", "th"))
            for chunk in chunks(batch.column("text")):
                h, row, first, number = anchors(chunk, width)
                row = row + chunk.first
                records.add(h, doc[row], text[row], first, number)
                if records.size >= FLUSH:
                    turn += 1 + int(doc[0])
                    yield from _deal(records, buckets, turn)
        if records.size:
            yield from _deal(records, buckets, turn + 1)

    return trimmed(run)


_ROWS = ["id", "doc", "th", "text"]
_FOUND = "doc long, th long, recs binary"
_PAIR = np.dtype([("h", "<u8"), ("first", "<i4"), ("number", "u1")])


def _by_document(doc: np.ndarray, text: np.ndarray, payload: np.ndarray) -> pa.Table:
    """One row for each document: its records as bytes."""
    order = np.lexsort((text, doc))
    d, t, p = doc[order], text[order], payload[order]
    new = np.ones(len(d), bool)
    new[1:] = (d[1:] != d[:-1]) | (t[1:] != t[:-1])
    cut = np.append(np.flatnonzero(new), len(d))
    raw, size = p.tobytes(), p.dtype.itemsize
    rows = [raw[a * size : b * size] for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
    return pa.table([pa.array(d[new], pa.int64()), pa.array(t[new], pa.int64()), pa.array(rows, pa.binary())], names=["doc", "th", "recs"])


def _repeated(table: pa.Table) -> pa.Table:
    """Records of one bucket whose anchor is in two documents."""
    h, doc, text, first, number, flag = (np.concatenate(c) for c in zip(*(_load(_spread(raw)) for raw in table["raw"].to_pylist()), strict=True))
    order = np.lexsort((doc, h))
    order = order[flag[order] != _THROUGH]
    keep = np.flatnonzero(flag == _THROUGH)
    if len(order):
        group, shared = shared_groups(h, doc, order)
        shared |= np.bincount(group, weights=flag[order] == _FIRST, minlength=len(shared)) > 0
        keep = np.concatenate([keep, order[shared[group]]])
    payload = np.zeros(len(keep), _PAIR)
    payload["h"], payload["first"], payload["number"] = h[keep], first[keep], number[keep]
    return _by_document(doc[keep], text[keep], payload)


# ---- passages -------------------------------------------------------------------------------------------------------

_RANGE = np.dtype([("a", "<i4"), ("b", "<i4")])


def _passages(raws: list[np.ndarray], rows: np.ndarray, first: np.ndarray, length: np.ndarray, most: int) -> np.ndarray:
    """Byte matrix of the passages, padded with zeros."""
    offs = np.concatenate([[0], np.cumsum([len(r) for r in raws])])
    data = np.concatenate([*raws, np.zeros(most, np.uint8)])
    at = (offs[rows] + first)[:, None] + np.arange(most)[None, :]
    out = data[at]
    out[np.arange(most)[None, :] >= length[:, None]] = 0
    return out


def _same_passage(h: np.ndarray, doc: np.ndarray, length: np.ndarray, passages: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """An order of the rows by anchor, passage and document, and where a new passage begins in it."""
    n, m = passages.shape
    wide = np.zeros((n, -(-m // 8) * 8), np.uint8)
    wide[:, :m] = passages
    words = wide.view("<u8")
    digest = length.astype(np.uint64)
    for j in range(words.shape[1]):
        digest = mix64(digest * _U(0x9FB21C651E98DF25) + words[:, j])
    order = np.lexsort((doc, digest, h))
    new = np.ones(n, bool)
    a, b = order[1:], order[:-1]
    new[1:] = (h[a] != h[b]) | (length[a] != length[b]) | (words[a] != words[b]).any(axis=1)
    return order, new


def _later(doc: np.ndarray, order: np.ndarray, new: np.ndarray) -> np.ndarray:
    """Rows whose passage a smaller document has (in the given order)."""
    lead = order[np.flatnonzero(new)][np.cumsum(new) - 1]
    out = np.zeros(len(doc), bool)
    out[order] = doc[order] > doc[lead]
    return out


def _passage_task(buckets: int, width: int):
    most = width - GRAM + width

    def deal(raws: list[np.ndarray], keys: list[tuple[int, int]], recs: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        rec = np.concatenate(recs)
        row = np.repeat(np.arange(len(recs)), [len(r) for r in recs])
        doc, text = (np.array(c, np.int64)[row] for c in zip(*keys, strict=True))
        first, number, h = rec["first"].astype(np.int64), rec["number"].astype(np.int64), rec["h"]
        length = number + width - 1
        passages = _passages(raws, row, first, length, most)
        order, new = _same_passage(h, doc, length, passages)
        later = _later(doc, order, new)
        out: list[list] = [[], [], [], [], []]
        if later.any():
            spans = np.zeros(int(later.sum()), _RANGE)
            spans["a"], spans["b"] = first[later], (first + length)[later]
            t = _by_document(doc[later], text[later], spans)
            for d, th, raw in zip(*(t[c].to_pylist() for c in ("doc", "th", "recs")), strict=True):
                for column, value in zip(out, ((d ^ th) % buckets, d, th, raw, None), strict=True):
                    column.append(value)
        left = np.flatnonzero(~later)
        for b, (hh, dd, tt, ff, nn, pp) in _by_bucket([h[left], doc[left], text[left], first[left], number[left], passages[left]], _bucket_of(h[left], buckets)):
            body = _squeezed(b"".join([np.int64(len(hh)).tobytes(), _planes(hh, 6), _planes(dd, 8), _planes(tt, 8), _planes(ff, 4), nn.astype("u1").tobytes(), np.ascontiguousarray(pp).tobytes()]))
            for column, value in zip(out, (b, None, None, None, body), strict=True):
                column.append(value)
        yield pa.record_batch([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()), strict=True)], names=["bucket", "doc", "th", "marks", "body"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raws: list[np.ndarray] = []
        keys: list[tuple[int, int]] = []
        recs: list[np.ndarray] = []
        size = 0
        for batch in batches:
            for doc, th, parts, text in zip(*(batch.column(c) for c in ("doc", "th", "recs", "text")), strict=True):
                rec = np.frombuffer(b"".join(parts.as_py()), _PAIR)
                raws.append(np.frombuffer(text.as_buffer(), np.uint8) if text.as_buffer() is not None else np.zeros(0, np.uint8))
                keys.append((doc.as_py(), th.as_py()))
                recs.append(rec)
                size += len(rec)
                if size >= FLUSH // 4:
                    yield from deal(raws, keys, recs)
                    raws, keys, recs, size = [], [], [], 0
            raws = [r.copy() for r in raws]  # batches aren't kept
        if size:
            yield from deal(raws, keys, recs)

    return trimmed(run)


def _mark(width: int):
    most = width - GRAM + width

    def read(body: bytes) -> list[np.ndarray]:
        n = int(np.frombuffer(body, "<i8", 1)[0])
        out, at = [], 8
        for size in (6, 8, 8, 4):
            out.append(_from_planes(body, at, n, size).view(np.uint64 if size == 6 else np.int64))
            at += size * n
        return [*out, np.frombuffer(body, "u1", n, at), np.frombuffer(body, "u1", n * most, at + n).reshape(n, most)]

    def run(table: pa.Table) -> pa.Table:
        done = table.filter(pa.compute.is_valid(table["marks"])).select(["doc", "th", "marks"]).rename_columns(["doc", "th", "recs"])
        bodies = [b for b in table["body"].to_pylist() if b is not None]
        if not bodies:
            return done
        h, doc, text, first, number, passages = (np.concatenate(c) for c in zip(*(read(_spread(b)) for b in bodies), strict=True))
        first, length = first.astype(np.int64), number.astype(np.int64) + width - 1
        order, new = _same_passage(h, doc, length, passages)
        later = _later(doc, order, new)
        lo, hi = [first[later]], [(first + length)[later]]
        who = [np.flatnonzero(later)]
        # passages that are the only one of their anchor hold no string of another
        kinds = np.bincount(np.unique(h[order[new]], return_inverse=True)[1])[np.unique(h, return_inverse=True)[1]]
        open_ = np.flatnonzero(~later & (kinds > 1))
        step = max(1, FLUSH // 40)
        by = open_[np.argsort(h[open_], kind="stable")]
        at = 0
        while at < len(by):  # strings of one anchor stay together
            end = min(len(by), at + step)
            while end < len(by) and h[by[end]] == h[by[end - 1]]:
                end += 1
            rows = by[at:end]
            at = end
            count = number[rows].astype(np.int64)
            row = np.repeat(rows, count)
            shift = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
            strings = np.lib.stride_tricks.sliding_window_view(passages, width, axis=1)[row, shift]
            hit = longest_previous_factors(strings, doc[row]) >= width
            row, shift = row[hit], shift[hit]
            if len(row):
                fresh = np.ones(len(row), bool)
                fresh[1:] = (row[1:] != row[:-1]) | (shift[1:] != shift[:-1] + 1)
                a = np.flatnonzero(fresh)
                z = np.append(a[1:], len(row)) - 1
                who.append(row[a])
                lo.append(first[row[a]] + shift[a])
                hi.append(first[row[a]] + shift[z] + width)
        rows = np.concatenate(who)
        spans = np.zeros(len(rows), _RANGE)
        spans["a"], spans["b"] = np.concatenate(lo), np.concatenate(hi)
        found = _by_document(doc[rows], text[rows], spans)
        return pa.concat_tables([done.cast(found.schema), found])

    return trimmed(run)


_RESULT = pa.schema([("id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string()), ("kept", pa.binary())])


def cut(data: np.ndarray, spans: np.ndarray) -> tuple[np.ndarray, int]:
    """The bytes outside all spans, and the number of maximal removed runs."""
    if not len(spans):
        return data, 0
    edge = np.zeros(len(data) + 1, np.int64)
    np.add.at(edge, spans["a"], 1)
    np.add.at(edge, spans["b"], -1)
    gone = np.cumsum(edge)[:-1] > 0
    runs = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
    return data[~gone], runs


def _finish(keep: bool, width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], [], [], [], []]
            for text, marks, copy in zip(batch.column("text"), batch.column("marks"), batch.column("copy"), strict=True):
                buffer = text.as_buffer()
                data = np.frombuffer(buffer, np.uint8) if buffer is not None and buffer.size else np.zeros(0, np.uint8)
                parts = marks.as_py()
                if copy.as_py() and len(data) >= width:
                    spans = np.array([(0, len(data))], _RANGE)
                else:
                    spans = np.frombuffer(b"".join(parts), _RANGE) if parts else np.zeros(0, _RANGE)
                left, runs = cut(data, spans)
                raw = left.tobytes()
                for column, value in zip(out, (len(data), len(data) - len(left), runs, hashlib.sha256(raw).hexdigest(), raw if keep else None), strict=True):
                    column.append(value)
            yield pa.record_batch([batch.column("id"), *(pa.array(c, f.type) for c, f in zip(out, list(_RESULT)[1:], strict=True))], schema=_RESULT)

    return run


def _copies(rows: DataFrame) -> DataFrame:
    """(doc, th, copy): documents whose whole text an earlier one has."""
    digests = stage(rows.select("doc", "th", F.unhex(F.sha2("text", 256)).alias("digest")), "digests")
    groups = digests.groupBy("digest").agg(F.min("doc").alias("first"), F.max("doc").alias("last"), F.count("*").alias("n")).where("first < last").drop("last")
    return join_totals(digests, stage(groups, "copied"), "digest", "n").where("doc > first").select("doc", "th", F.lit(True).alias("copy")).distinct()


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, keep_text: bool = False) -> DataFrame:
    """(id_col, n_bytes, n_removed, n_spans, kept_sha256, kept) for each row of ``docs``.

    ``kept``, the remaining bytes, is null unless ``keep_text``. ``width`` lies between 50 and 250.
    """
    spark = docs.sparkSession
    prepare(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = rows.select("id", F.coalesce("id", F.lit(_LAST)).alias("doc"), F.xxhash64("text").alias("th"), "text")
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(BUCKETS, int(total) // BUCKET_BYTES + 1)
    copies = stage(_copies(rows), "copies")
    # all three joins below take the same rows by the same key, so the texts are shuffled once
    original = rows.join(copies.hint("merge"), ["doc", "th"], "left").where("copy is null").select(*_ROWS)
    dealt = original.mapInArrow(_anchor_task(buckets, width), _DEALT)
    found = dealt.groupBy("bucket").applyInArrow(trimmed(_repeated), _FOUND).groupBy("doc", "th").agg(F.collect_list("recs").alias("recs"))
    passages = rows.join(found.hint("merge"), ["doc", "th"]).select(*_ROWS, "recs").mapInArrow(_passage_task(buckets, width), "bucket long, doc long, th long, marks binary, body binary")
    marks = passages.groupBy("bucket").applyInArrow(_mark(width), _FOUND).groupBy("doc", "th").agg(F.collect_list("recs").alias("marks"))
    cutting = rows.join(marks.hint("merge"), ["doc", "th"], "left").join(copies.hint("merge"), ["doc", "th"], "left").select(*_ROWS, "marks", "copy")
    done = cutting.mapInArrow(_finish(keep_text, width), "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
    return done.withColumnRenamed("id", id_col)
