"""Benchmark passages in documents, by multi-pattern search with block shifts.

Words are runs of ASCII letters and digits and of all non-ASCII characters, A-Z
counted as a-z; texts are compared as their words joined by single spaces. A
pattern is a window of ``width`` consecutive words of a benchmark item (the
whole item where it is shorter). The search is that of Wu and Manber:

* SHIFT says for a block of bytes how far the search may move on, since no
  pattern has that block nearer to the end of its first ``m`` bytes;
* where the shift is 0, the block's bucket lists the patterns that end so;
* the listed patterns are compared with the text byte by byte.

A chunk of documents is searched from many places at once: each *lane* has its
own position, and all lanes look up their shift and move on together.

Patterns are places in the items' own words, not copies. They are built in blocks
of items of about ``ITEM_BYTES`` bytes, so what is broadcast at a time is bounded
(some ten times that) however large the benchmark is; the documents are read once
for all items of a block, and with several blocks the results are merged.

Edge cases: a null text has no words; an item without words or with a null id
has no window; rows of one item id count as one item; null and repeated
document ids keep one result row for each input row; other columns aren't read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytekit import chunks
from .common import prepare, schema_of, whole_row

ITEM_BYTES = 16 << 20
LANES = 4096
_BITS = 20
_FOLD = np.uint64(0x9E3779B97F4A7C15)


def _fold_table() -> bytes:
    """Separators to spaces, A-Z to a-z, all else as it is."""
    out = bytearray(range(256))
    for b in range(128):
        c = chr(b)
        out[b] = ord(c.lower()) if c.isalnum() else 0x20
    return bytes(out)


_TABLE = _fold_table()


def words_of(text: bytes) -> list[bytes]:
    return text.translate(_TABLE).split(b" ")


def clean_words(text: bytes) -> list[bytes]:
    """Words of a UTF-8 text, lower-cased in A-Z."""
    return [w for w in words_of(text) if w]


def windows(text: str, width: int) -> list[bytes]:
    words = clean_words(text.encode())
    if not words:
        return []
    if len(words) <= width:
        return [b" " + b" ".join(words) + b" "]
    return [b" " + b" ".join(words[i : i + width]) + b" " for i in range(len(words) - width + 1)]


def _codes(text: bytes) -> np.ndarray:
    """The 8 bytes from each place on as a number."""
    return np.ndarray((max(0, len(text) - 7),), dtype="<u8", buffer=text, strides=(1,))


class ShiftSearch:
    """Search for patterns whose lengths lie within a factor of two: stretches of one text, which are not copied."""

    def __init__(self, joined: bytes, off: np.ndarray, length: np.ndarray):
        self.m = m = int(length.min())
        self.block = b = max(1, min(8, m // 2))
        self.mask = np.uint64((1 << (8 * b)) - 1)
        self.head = np.uint64((1 << (8 * min(8, m))) - 1)
        self.shift = np.full(1 << _BITS, m - b + 1, dtype=np.int32)
        code = _codes(joined)
        for j in range(m - b + 1):
            np.minimum.at(self.shift, self._slot(code[off + j]), m - b - j)
        slots = self._slot(code[off + (m - b)]).astype(np.int32)
        # buckets as runs of equal slots
        self.order = np.argsort(slots, kind="stable").astype(np.int32)
        self.slots = slots[self.order]
        self.off, self.length = off.astype(np.int32), length.astype(np.int32)

    def _slot(self, code: np.ndarray) -> np.ndarray:
        return ((code & self.mask) * _FOLD >> np.uint64(64 - _BITS)).astype(np.int64)

    def find(self, text: bytes, joined: bytes) -> list[tuple[int, int]]:
        """(offset, pattern) of all occurrences; ``text`` ends with 8 bytes that no pattern has."""
        n = len(text) - 8 - self.m
        if n < 0:
            return []
        code = _codes(text)
        edges = np.linspace(0, n + 1, min(LANES, n + 1) + 1).astype(np.int64)
        at, end = edges[:-1].copy(), edges[1:]
        seen: list[np.ndarray] = []
        reach = self.m - self.block
        while at.size:
            slot = self._slot(code[at + reach])
            step = self.shift[slot]
            stop = step == 0
            if stop.any():
                seen.append(np.stack([at[stop], slot[stop]]))
                step = np.where(stop, 1, step)
            at = at + step
            live = at < end
            if not live.all():
                at, end = at[live], end[live]
        if not seen:
            return []
        where, slot = np.concatenate(seen, axis=1)
        # the patterns of each bucket, first compared by their first bytes, then whole
        lo, hi = np.searchsorted(self.slots, slot, "left"), np.searchsorted(self.slots, slot, "right")
        found, own = [], _codes(joined)
        for part in np.array_split(np.arange(len(where)), max(1, int((hi - lo).sum()) >> 20)):
            size = (hi - lo)[part]
            row = np.repeat(part, size)
            entry = self.order[np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size) + lo[row]]
            same = np.flatnonzero((code[where[row]] ^ own[self.off[entry]]) & self.head == 0)
            for w, i in zip(where[row[same]].tolist(), entry[same].tolist(), strict=True):
                if text.startswith(joined[self.off[i] : self.off[i] + self.length[i]], w):
                    found.append((w, i))
        return found


class PatternBlock:
    """The windows of some benchmark items, grouped by length: places in the items' own words."""

    def __init__(self, items: list[tuple[str, str]], width: int):
        self.names = sorted({item for item, _ in items})
        number = {n: k for k, n in enumerate(self.names)}
        parts, words, owner = [], [], []
        for item, text in items:
            own = clean_words(text.encode())
            if own:
                parts.append(b" " + b" ".join(own) + b" ")
                words.append(len(own))
                owner.append(number[item])
        self.joined = b"".join(parts) + b"\0" * 16
        n = np.array(words, np.int64)
        spaces = np.flatnonzero(np.frombuffer(self.joined, np.uint8) == 0x20)
        k = np.minimum(n, width)
        count = n - k + 1
        item = np.repeat(np.arange(len(n)), count)
        first = np.arange(len(item)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(np.cumsum(n + 1) - (n + 1), count)
        off = spaces[first] if len(first) else np.zeros(0, np.int64)
        length = (spaces[first + k[item]] if len(first) else off) + 1 - off
        group = np.minimum(np.floor(np.log2(np.maximum(length, 1))).astype(int) + 1, 6)
        self.searches = []
        for g in np.unique(group):
            rows = np.flatnonzero(group == g)
            self.searches.append((ShiftSearch(self.joined, off[rows], length[rows]), k[item[rows]].astype(np.int32), np.array(owner, np.int32)[item[rows]]))

    def matches(self, text: bytes) -> Iterator[tuple[int, int, str]]:
        """(offset, number of words, item) of all occurrences."""
        for search, sizes, owners in self.searches:
            for where, i in search.find(text, self.joined):
                yield where, int(sizes[i]), self.names[owners[i]]


def scan_chunk(block: PatternBlock, texts: list[bytes]) -> list[tuple[int, list[tuple[int, int]], set[str]]]:
    """For each text its number of words, the hit runs of words and the items that occur."""
    parts, counts = [], []
    for text in texts:
        words = clean_words(text)
        counts.append(len(words))
        if words:
            parts += [b" ", b" ".join(words), b" \n"]
    joined = b"".join(parts) + b"\n" * 8
    out: list[tuple[int, list[tuple[int, int]], set[str]]] = [(n, [], set()) for n in counts]
    found = list(block.matches(joined))
    if found:
        spaces = np.flatnonzero(np.frombuffer(joined, dtype=np.uint8) == 0x20)
        firsts = np.concatenate([[0], np.cumsum([n + 1 if n else 0 for n in counts])])
        index = np.searchsorted(spaces, [f[0] for f in found])
        docs = np.searchsorted(firsts, index, side="right") - 1
        for (_, size, item), at, doc in zip(found, index.tolist(), docs.tolist(), strict=True):
            out[doc][1].append((at - int(firsts[doc]), at - int(firsts[doc]) + size))
            out[doc][2].add(item)
    return out


def _covered(runs: list[tuple[int, int]]) -> int:
    total, upto = 0, 0
    for a, b in sorted(runs):
        total += max(0, b - max(a, upto))
        upto = max(upto, b)
    return total


_FOUND = pa.schema([("uid", pa.int64()), ("id", pa.int64()), ("n_words", pa.int64()), ("runs", pa.binary()), ("items", pa.list_(pa.string()))])
_RESULT = pa.schema([("id", pa.int64()), ("n_words", pa.int64()), ("n_hit", pa.int64()), ("n_items", pa.int64()), ("items_sha256", pa.string()), ("items", pa.list_(pa.string()))])


def find_items(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", width: int = 10, carry: bool = False) -> DataFrame:
    """(id_col, n_words, n_hit, n_items, items_sha256, contaminated, items) for each row of ``docs``.

    With ``carry``, also the whole input row as the struct ``row``.
    """
    spark = docs.sparkSession
    prepare(spark)
    items = benchmark.select(F.col(item_col).cast("string").alias("item"), F.col(item_text_col).alias("text")).where("item is not null and text is not null")
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_blocks = max(1, -(-int(size) // ITEM_BYTES))
    rows = docs.select(F.monotonically_increasing_id().alias("uid"), F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), *([whole_row(docs)] * carry))
    shape = schema_of("id long, n_words long, n_hit long, n_items long, items_sha256 string, items array<string>", docs if carry else None)
    parts = []
    for b in range(n_blocks):
        block = items.where(F.pmod(F.xxhash64("item"), F.lit(n_blocks)) == b).collect()
        sent = spark.sparkContext.broadcast(PatternBlock([(r.item, r.text) for r in block], width))
        parts.append(_search(rows, sent, schema_of("uid long, id long, n_words long, runs binary, items array<string>", docs if carry else None)))
    if n_blocks == 1:
        found = parts[0].mapInArrow(_finish, shape)
    else:
        every = parts[0]
        for p in parts[1:]:
            every = every.unionByName(p)
        merged = every.groupBy("uid", "id").agg(F.max("n_words").alias("n_words"), F.array_join(F.transform(F.collect_list("runs"), F.hex), "").alias("h"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"), *([F.first("row").alias("row")] * carry))
        merged = merged.select("uid", "id", "n_words", F.unhex("h").alias("runs"), "items", *(["row"] * carry))
        found = merged.mapInArrow(_finish, shape)
    return found.select(F.col("id").alias(id_col), "n_words", "n_hit", "n_items", "items_sha256", (F.col("n_hit") > 0).alias("contaminated"), "items", *(["row"] * carry))


def _search(rows: DataFrame, sent, shape) -> DataFrame:
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for chunk in chunks(batch.column("text")):
                raw, off = chunk.data.tobytes(), chunk.offsets.tolist()
                found += scan_chunk(sent.value, [raw[a:b] for a, b in zip(off, off[1:], strict=False)])
            runs = [np.array(r, dtype="<i8").tobytes() for _, r, _ in found]
            yield _with_row([batch.column("uid"), batch.column("id"), [n for n, _, _ in found], runs, [sorted(i) for _, _, i in found]], _FOUND, batch)

    return rows.mapInArrow(scan, shape)


def _with_row(columns: list, schema: pa.Schema, batch: pa.RecordBatch) -> pa.RecordBatch:
    if "row" in batch.schema.names:
        return pa.record_batch([*columns, batch.column("row")], schema=schema.append(batch.schema.field("row")))
    return pa.record_batch(columns, schema=schema)


def _finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        hit = [_covered(np.frombuffer(r, dtype="<i8").reshape(-1, 2).tolist()) if r else 0 for r in batch.column("runs").to_pylist()]
        items = [sorted(i) for i in batch.column("items").to_pylist()]
        digest = [hashlib.sha256(",".join(i).encode()).hexdigest() for i in items]
        yield _with_row([batch.column("id"), batch.column("n_words"), hit, [len(i) for i in items], digest, items], _RESULT, batch)
