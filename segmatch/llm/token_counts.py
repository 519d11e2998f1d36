"""Token counts of whole texts, from the distinct pre-tokens of the corpus.

Three steps, none of which makes token ids for a document:

1. every distinct pre-token and its frequency in the whole corpus;
2. the number of pieces of each, counted once;
3. per-document pre-token frequencies joined to these numbers and summed.

The ``head`` most frequent pre-tokens (a fixed bound, 131,072) are joined by a
lookup in the task that reads the document; all others are joined by a shuffle
on the pre-token. Both give the same numbers, so the bound decides only how
many rows are shuffled.

Edge cases: null text counts as empty and has 0 bytes and 0 tokens; a null or
repeated ``id_col`` value keeps one result row for each input row; an empty
table gives an empty result; columns besides the two named are not read.
"""

from __future__ import annotations

import json
import os
import re
import unicodedata
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import prepare, stage

HEAD = 1 << 17
#: A task hands on its counts when it holds this many distinct pre-tokens.
FLUSH = 300_000

#: Characters below this code point are their own NFC and lower-case alike everywhere, but for the few excluded here.
_SIMPLE_END = 0x250
_ODD = {0x1C, 0x1D, 0x1E, 0x1F, 0x130}


def _classes(prefix: str) -> str:
    return "".join(re.escape(chr(c)) for c in range(_SIMPLE_END) if unicodedata.category(chr(c)).startswith(prefix))


_WHITE = "\\t-\\r\\x20\\x85\\xa0"
_SIMPLE = re.compile("[" + "".join(re.escape(chr(c)) for c in range(_SIMPLE_END) if c not in _ODD) + "]*")


@lru_cache(1)
def _pattern() -> re.Pattern:
    letters, numbers = _classes("L"), _classes("N")
    return re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{letters}]+|[{numbers}]|[^{_WHITE}{letters}{numbers}]+")


@lru_cache(1)
def _byte_letters() -> dict[int, str]:
    """The printable stand-in of each byte in byte-level BPE vocabularies."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


# The normalizer and the split that the short way below stands for, as the library writes them.
_NORMALIZER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]}
_SPLIT = {
    "type": "Sequence",
    "pretokenizers": [
        {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
        {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
    ],
}


def _byte_level(spec: dict | None) -> bool:
    return spec is not None and (spec["type"] == "ByteLevel" or any(_byte_level(s) for s in spec.get("pretokenizers", ())))


class PreTokenizer:
    """Splits text as the library does, and counts the pieces of one pre-token."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        known = json.loads(self.tok.to_str())
        # the short way is that of one way to normalise and split; any other file goes through the library throughout
        self.simple = known["normalizer"] == _NORMALIZER and known["pre_tokenizer"] == _SPLIT
        if not (self.simple or _byte_level(known["pre_tokenizer"])):
            raise ValueError("only vocabularies of byte-level pre-tokens can be counted from pre-tokens")
        special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        self.special = re.compile("|".join(map(re.escape, sorted(special, key=len, reverse=True)))) if special else None
        self.mark = os.path.commonprefix(special)
        self.back = {v: k for k, v in _byte_letters().items()}

    def counts(self, text: str) -> tuple[Counter, int]:
        """Frequencies of pre-tokens, and the number of special tokens."""
        if self.special is None or self.mark not in text:
            return self._plain(text), 0
        parts = self.special.split(text)
        total: Counter = Counter()
        for part in parts:
            total.update(self._plain(part))
        return total, len(parts) - 1

    def _plain(self, text: str) -> Counter:
        if self.simple and _SIMPLE.fullmatch(text):
            return Counter(_pattern().findall(text.lower()))
        found = self.tok.pre_tokenizer.pre_tokenize_str(self.tok.normalizer.normalize_str(text) if self.tok.normalizer else text)
        return Counter(bytes(self.back[c] for c in word).decode("utf-8", "surrogateescape") for word, _ in found)

    def pieces(self, pretoken: str) -> int:
        letters = _byte_letters()
        return len(self.tok.model.tokenize("".join(letters[b] for b in pretoken.encode("utf-8", "surrogateescape"))))


@lru_cache(2)
def _pretokenizer(path: str) -> PreTokenizer:
    return PreTokenizer(path)


_FREQ = pa.schema([("token", pa.string()), ("freq", pa.int64())])
_PIECES = pa.schema([("token", pa.string()), ("freq", pa.int64()), ("pieces", pa.int64())])
_ROWS = pa.schema([("uid", pa.int64()), ("id", pa.int64()), ("bytes", pa.int64()), ("known", pa.int64()), ("token", pa.string()), ("freq", pa.int64())])


def vocabulary(texts: DataFrame, path: str) -> DataFrame:
    """(token, freq, pieces): each distinct pre-token of the column ``text`` and its number of pieces."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool, seen = _pretokenizer(path), Counter()
        for batch in batches:
            for text in batch.column(0):
                if (t := text.as_py()) is not None:
                    seen.update(tool.counts(t)[0])
                    if len(seen) >= FLUSH:
                        yield pa.record_batch([list(seen), list(seen.values())], schema=_FREQ)
                        seen.clear()
        if seen:
            yield pa.record_batch([list(seen), list(seen.values())], schema=_FREQ)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = _pretokenizer(path)
        for batch in batches:
            pieces = pa.array([tool.pieces(t) for t in batch.column("token").to_pylist()], pa.int64())
            yield pa.record_batch([batch.column("token"), batch.column("freq"), pieces], schema=_PIECES)

    found = texts.select("text").mapInArrow(split, "token string, freq long")
    return found.groupBy("token").agg(F.sum("freq").alias("freq")).mapInArrow(count, "token string, freq long, pieces long")


def count_tokens(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 2048, head: int = HEAD) -> DataFrame:
    """(id_col, n_bytes, n_tokens, over_limit) for each row of ``docs``.

    ``path``: a byte-level BPE vocabulary file of the tokenizers library whose
    pre-tokens are letters, single digits and runs of other characters.
    """
    spark = docs.sparkSession
    prepare(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    vocab = stage(vocabulary(rows, path), "pieces")
    top = vocab.orderBy(F.desc("freq"), "token").limit(head).select("token", "pieces").toArrow()
    known = spark.sparkContext.broadcast(dict(zip(top["token"].to_pylist(), top["pieces"].to_pylist(), strict=True)))

    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool, have = _pretokenizer(path), known.value
        for batch in batches:
            out: list[list] = [[], [], [], [], [], []]
            for uid, key, text in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                text = text or ""
                found, special = tool.counts(text)
                total = special
                for token, n in found.items():
                    pieces = have.get(token)
                    if pieces is None:
                        for column, value in zip(out, (uid, key, None, None, token, n), strict=True):
                            column.append(value)
                    else:
                        total += pieces * n
                for column, value in zip(out, (uid, key, len(text.encode()), total, None, None), strict=True):
                    column.append(value)
            yield pa.record_batch(out, schema=_ROWS)

    tallied = rows.select(F.monotonically_increasing_id().alias("uid"), "id", "text").mapInArrow(tally, "uid long, id long, bytes long, known long, token string, freq long")
    # rows without a token get a key of their own, so that they don't meet in one task
    keyed = tallied.withColumn("key", F.coalesce("token", F.concat(F.lit("\0"), F.col("uid").cast("string"))))
    joined = keyed.join(vocab.select(F.col("token").alias("key"), "pieces"), "key", "left")
    total = F.sum(F.coalesce("known", F.lit(0)) + F.coalesce(F.col("freq") * F.col("pieces"), F.lit(0)))
    counted = joined.groupBy("uid", "id").agg(F.max("bytes").alias("n_bytes"), total.alias("n_tokens"))
    return counted.select(F.col("id").alias(id_col), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
