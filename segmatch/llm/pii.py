"""Personal data in whole texts: fixed patterns, and a character-level tagger.

*Base spans* are the leftmost non-overlapping matches of each kind's pattern
over the whole text that pass the kind's check. To these the tagger adds spans:

1. A BiLSTM with CRF transitions is trained in numpy on labelled windows: windows
   of sampled documents labelled with their base spans, and windows of ordinary
   text into which made-up addresses and numbers are written in many styles.
   Training reads at most ``TRAIN_DOCS`` documents, of each at most
   ``TRAIN_PER_DOC`` windows drawn from the whole text, and ``TRAIN_WINDOWS`` in all.
2. Every text is covered by windows of ``WINDOW`` characters, one each ``STEP``,
   and each is decoded. Two windows share more characters than any number has that
   passes its check. An address may be of any length: every longer stretch that
   can hold one has a window of its own that reaches beyond both its ends. So each
   span that can be added lies in a window, off its edges.
3. The spans of all windows of a document are reconciled together: spans cut off
   by a window's edge are left to its neighbour; equal spans are counted; among
   overlapping ones the most often found wins, then the longer, then the earlier;
   none overlaps a base span, and each must pass the check of its kind.

A span that passes a check has a digit or an @ sign, and none that overlaps a base
span is added. So a window in which all of these lie in base spans adds nothing,
and is not decoded; the result is that of decoding every window (``every``).

Offsets are code points, ends exclusive. Edge cases: a null text counts as
empty; null and repeated ids keep one result row for each input row; with no
text to train on, only base spans are found; runs of digits may have any length;
other columns aren't read.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import prepare, schema_of, trimmed, whole_row
from .tagger import AT_SIGN, DIGIT, Tagger, classes

KINDS = ("email", "ip", "card", "phone")
WINDOW = 64
STEP = 16
TRAIN_DOCS = 2000
TRAIN_PER_DOC = 4
TRAIN_WINDOWS = 2400
BATCH = 1024

Span = tuple[int, int, int]  # kind, start, end

_LOCAL = re.compile(r"[A-Za-z0-9._%+-]+$")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a match never begins inside a run of digits, so these need no attempts there
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_TRIGGER = re.compile(r"[@0-9]")
#: Every span that has the shape of an address lies in one of these.
_ADDRESSES = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++(?: ?@ ?[A-Za-z0-9._%+-]++)++")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def good_ip(s: str) -> bool:
    # parts may be longer than any number that can be read
    return all(len(p) <= 3 and int(p or "0") <= 255 for p in (q.lstrip("0") for q in s.split(".")))


def good_card(s: str) -> bool:
    d = _digits(s)
    return 14 <= len(d) <= 19 and luhn(d)


def good_phone(s: str) -> bool:
    return 10 <= len(_digits(s)) <= 15


def _emails(text: str) -> Iterator[Span]:
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        domain = _DOMAIN.match(text, at + 1) if start < at else None
        if domain:
            done = domain.end()
            yield 0, start, done
        at = text.find("@", max(at + 1, done))


def base_spans(text: str) -> list[Span]:
    """Matches of the fixed patterns, by start, then kind."""
    found: list[Span] = []
    if "@" in text:
        found += _emails(text)
    if re.search("[0-9]", text):
        found += [(1, m.start(), m.end()) for m in _IP.finditer(text) if good_ip(m[0])]
        found += [(2, m.start(), m.end()) for m in _CARD.finditer(text) if good_card(m[0])]
        if "+" in text:
            found += [(3, m.start(), m.end()) for m in _PHONE.finditer(text) if good_phone(m[0])]
    return sorted(found, key=lambda s: (s[1], s[0]))


#: What a span that the tagger proposes must look like, besides its kind's check.
_SHAPE = (
    re.compile(r"[A-Za-z0-9._%+-]+ ?@ ?[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+"),
    re.compile(r"[0-9]{1,3}(?:\.[0-9]{1,3}){3}"),
    re.compile(r"[0-9](?:[ -]?[0-9])+"),
    re.compile(r"\+?(?:[0-9]{1,3}[ .-])?\(?[0-9]{2,4}\)?[ .-][0-9]{2,4}(?:[ .-]?[0-9]{2,4}){1,3}"),
)
_CHECK = (lambda s: True, good_ip, good_card, good_phone)


def plausible(kind: int, text: str) -> bool:
    return bool(_SHAPE[kind].fullmatch(text)) and _CHECK[kind](text)


def open_places(code: np.ndarray, base: list[Span]) -> np.ndarray:
    """Places of the digits and @ signs that no base span covers; ``code``: the text's character classes."""
    at = np.flatnonzero((code == AT_SIGN) | (code == DIGIT))
    if len(at) and base:
        covered = np.zeros(len(code) + 1, np.int32)
        for _, s, e in base:
            covered[s] += 1
            covered[e] -= 1
        at = at[np.cumsum(covered)[at] == 0]
    return at


def _stretches(text: str) -> Iterator[tuple[int, int]]:
    """Stretches that can hold an address too long for two windows to share."""
    return ((m.start(), m.end()) for m in (_ADDRESSES.finditer(text) if "@" in text else ()) if m.end() - m.start() >= WINDOW - STEP)


def _around(a: int, b: int) -> tuple[int, int]:
    at = max(0, a - STEP)
    return at, -(-(b + 1 - at) // WINDOW) * WINDOW


def windows(text: str, base: list[Span] = [], code: np.ndarray | None = None) -> list[tuple[int, int]]:  # noqa: B006
    """(start, width) of the windows that hold a digit or an @ sign outside ``base``."""
    code = classes(text) if code is None else code
    places = open_places(code, base)
    if not len(places):
        return []
    grid = np.unique((places // STEP)[:, None] - np.arange(WINDOW // STEP)[None, :])
    out = [(a, WINDOW) for a in (grid[grid >= 0] * STEP).tolist()]
    for a, b in _stretches(text):
        if np.searchsorted(places, a) < np.searchsorted(places, b):
            out.append(_around(a, b))
    return out


def every_window(text: str) -> list[tuple[int, int]]:
    """All windows of a text, whatever they hold."""
    return [*((a, WINDOW) for a in range(0, len(text), STEP)), *(_around(a, b) for a, b in _stretches(text))]


def tags_of(spans: list[Span], a: int, width: int = WINDOW) -> np.ndarray:
    """Tags of the window that starts at ``a``."""
    y = np.zeros(width, np.int64)
    for kind, s, e in spans:
        lo, hi = max(s, a), min(e, a + width)
        if lo < hi:
            y[lo - a : hi - a] = 2 * kind + 2
            if s >= a:
                y[s - a] = 2 * kind + 1
            else:
                y[lo - a] = 2 * kind + 1
    return y


def spans_of(tags: np.ndarray) -> list[Span]:
    """Spans of a row of tags."""
    out, at = [], 0
    marks = np.flatnonzero(tags)
    if not len(marks):
        return out
    row = tags.tolist()
    for at in marks.tolist():
        t = row[at]
        if t % 2:
            end = at + 1
            while end < len(row) and row[end] == t + 1:
                end += 1
            out.append(((t - 1) // 2, at, end))
    return out


def _padded(text: str, a: int, width: int = WINDOW) -> np.ndarray:
    x = np.zeros(width, np.uint8)
    c = classes(text[a : a + width])
    x[: len(c)] = c
    return x


def _made_up(rng: np.random.Generator) -> tuple[int, str]:
    """A kind and a made-up value in one of many styles."""
    kind = int(rng.integers(4))
    num = lambda n: "".join(map(str, rng.integers(0, 10, n)))
    word = lambda: "".join(chr(97 + int(c)) for c in rng.integers(0, 26, rng.integers(3, 9)))
    if kind == 0:
        at = ["@", "@", "@", " @ "][rng.integers(4)]
        local = word() + ["", "." + word(), num(2), "_" + word()][rng.integers(4)]
        return kind, local + at + word() + "." + ["com", "org", "net", "example.com", "co.uk"][rng.integers(5)]
    if kind == 1:
        return kind, ".".join(str(int(x)) for x in rng.integers(0, 256, 4))
    if kind == 2:
        body = "4" + num(14)
        full = body + next(c for c in "0123456789" if luhn(body + c))
        sep = ["", " ", "-"][rng.integers(3)]
        return kind, sep.join(full[i : i + 4] for i in range(0, 16, 4))
    a, b, c = num(3), num(3), num(4)
    styles = (f"+1 ({a}) {b}-{c}", f"+1 {a} {b} {c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"+{num(2)} {num(3)} {num(6)}", f"+1-{a}-{b}-{c}")
    return kind, styles[rng.integers(len(styles))]


def train(windows: list[tuple[str, list[Span]]], carriers: list[str], seed: int = 3, extra: int = 1200) -> Tagger:
    """Fit on labelled windows and on made-up spans in ordinary text."""
    rng = np.random.default_rng(seed)
    xs, ys = [], []
    for text, spans in windows:
        xs.append(_padded(text, 0))
        ys.append(tags_of(spans, 0))
    for _ in range(extra):
        text = carriers[rng.integers(len(carriers))] if carriers else ""
        kind, value = _made_up(rng)
        cut = int(rng.integers(0, max(1, min(len(text), WINDOW - len(value) // 2))))
        gap = ["", " ", "\n", ": "][rng.integers(4)] if cut else ""
        full = text[:cut].rstrip() + (gap or " ") + value + [" ", ". ", ", ", "\n"][rng.integers(4)] + text[cut:].lstrip()
        start = full.index(value)
        if re.search("[@0-9]", text):
            continue
        xs.append(_padded(full, 0))
        ys.append(tags_of([(kind, start, start + len(value))], 0))
    tagger = Tagger(len(KINDS))
    if xs:
        tagger.fit(np.array(xs), np.array(ys), epochs=5)
    return tagger


def reconcile(text: str, base: list[Span], proposed: list[Span]) -> list[Span]:
    """Base spans with those proposed spans that win, by start, then kind."""
    votes = Counter(s for s in proposed if plausible(s[0], text[s[1] : s[2]]))
    taken = [(s, e) for _, s, e in base]
    extra = []
    for kind, s, e in sorted(votes, key=lambda x: (-votes[x], x[1] - x[2], x[1], x[0])):
        if all(e <= a or s >= b for a, b in taken):
            taken.append((s, e))
            extra.append((kind, s, e))
    return sorted([*base, *extra], key=lambda s: (s[1], s[0]))


def digest(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in spans)


def find_all(tagger: Tagger | None, texts: list[str], every: bool = False) -> list[tuple[list[Span], list[Span]]]:
    """Base spans and all spans of each text; ``every``: decode windows that can't add a span as well."""
    base = [base_spans(t) for t in texts]
    proposed: list[list[Span]] = [[] for _ in texts]
    if tagger is not None:
        rows: dict[int, list[tuple[int, int]]] = {}  # by width
        xs: dict[int, list[np.ndarray]] = {}

        def flush(width: int) -> None:
            tags = tagger.decode(np.array(xs.pop(width)))
            for (doc, a), row in zip(rows.pop(width), tags, strict=True):
                n = len(texts[doc])
                for kind, s, e in spans_of(row):
                    whole = (s > 0 or a == 0) and (e < width or a + e >= n) and a + e <= n
                    if whole:
                        proposed[doc].append((kind, a + s, a + e))

        for doc, text in enumerate(texts):
            if not every and not _TRIGGER.search(text):
                continue
            code = classes(text)
            for at, width in every_window(text) if every else windows(text, base[doc], code):
                piece = code[at : at + width]
                x = np.zeros(width, np.uint8)
                x[: len(piece)] = piece
                rows.setdefault(width, []).append((doc, at))
                xs.setdefault(width, []).append(x)
                if len(xs[width]) * width >= BATCH * WINDOW:
                    flush(width)
        for width in list(xs):
            flush(width)
    return [(b, reconcile(t, b, p)) for t, b, p in zip(texts, base, proposed, strict=True)]


_RESULT = pa.schema([("id", pa.int64()), *[(f"n_{k}", pa.int64()) for k in KINDS], ("n_spans", pa.int64()), ("base_sha256", pa.string()), ("spans", pa.string()), ("redacted", pa.string())])


@lru_cache(1)
def _sample_schema() -> pa.Schema:
    return pa.schema([("text", pa.string()), ("spans", pa.list_(pa.int32())), ("carrier", pa.bool_())])


def _training_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of each text some of the windows that hold a digit or an @ sign, and one that holds neither, drawn from the whole text."""
    for batch in batches:
        out: list[list] = [[], [], []]
        for text in batch.column("text").to_pylist():
            if not text:
                continue
            rng = np.random.default_rng(len(text))
            base, code = base_spans(text), classes(text)
            starts = np.array(sorted({a for a, width in windows(text, [], code) if width == WINDOW}), np.int64)
            for at in sorted(rng.choice(starts, min(len(starts), TRAIN_PER_DOC), replace=False).tolist()):
                own = [(k, max(0, s - at), min(WINDOW, e - at)) for k, s, e in base if e > at and s < at + WINDOW]
                out[0].append(text[at : at + WINDOW])
                out[1].append([v for s in own for v in s])
                out[2].append(False)
            plain = np.setdiff1d(np.arange(0, len(text), STEP), starts)
            if len(plain):
                at = int(rng.choice(plain))
                out[0].append(text[at : at + WINDOW])
                out[1].append([])
                out[2].append(True)
        yield pa.record_batch(out, schema=_sample_schema())


def learn(docs: DataFrame, id_col: str, text_col: str, train_docs: int = TRAIN_DOCS, train_windows: int = TRAIN_WINDOWS) -> Tagger | None:
    """Train on windows of at most ``train_docs`` distinct documents, chosen by a hash."""
    picked = docs.select(F.xxhash64(F.col(id_col), F.col(text_col)).alias("h"), F.col(text_col).alias("text"))
    bound = picked.select("h").orderBy("h").limit(train_docs).agg(F.max("h")).first()[0]
    if bound is None:
        return None
    rows = picked.where(F.col("h") <= bound).dropDuplicates(["h"]).select("text").mapInArrow(_training_windows, "text string, spans array<int>, carrier boolean")
    got = rows.orderBy(F.xxhash64("text"), "text", F.col("spans").cast("string"), "carrier").limit(train_windows).collect()
    if not got:
        return None
    return train([(r.text, [tuple(r.spans[i : i + 3]) for i in range(0, len(r.spans), 3)]) for r in got], [r.text for r in got if r.carrier])


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", redact: bool = False, carry: bool = False) -> DataFrame:
    """(id_col, n_email, n_ip, n_card, n_phone, n_spans, base_sha256, spans, redacted) for each row of ``docs``.

    Counts and ``spans`` are of all spans; ``redacted``, null unless asked for,
    is the text with each span replaced by its kind in brackets. With ``carry``,
    also the whole input row as the struct ``row``.
    """
    spark = docs.sparkSession
    prepare(spark)
    sent = spark.sparkContext.broadcast(learn(docs, id_col, text_col))

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t or "" for t in batch.column("text").to_pylist()]
            found = find_all(sent.value, texts)
            counts = [Counter(s[0] for s in every) for _, every in found]
            columns = [batch.column("id"), *[[c[k] for c in counts] for k in range(len(KINDS))]]
            columns.append([len(every) for _, every in found])
            columns.append([hashlib.sha256(digest(base).encode()).hexdigest() for base, _ in found])
            columns.append([digest(every) for _, every in found])
            columns.append([replaced(t, every) for t, (_, every) in zip(texts, found, strict=True)] if redact else pa.nulls(len(texts), pa.string()))
            schema = _RESULT.append(batch.schema.field("row")) if carry else _RESULT
            yield pa.record_batch([*columns, *([batch.column("row")] if carry else [])], schema=schema)

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), *([whole_row(docs)] * carry))
    shape = ", ".join(["id long", *[f"n_{k} long" for k in KINDS], "n_spans long", "base_sha256 string", "spans string", "redacted string"])
    return rows.mapInArrow(trimmed(find), schema_of(shape, docs if carry else None)).withColumnRenamed("id", id_col)


def replaced(text: str, spans: list[Span]) -> str:
    """The text with each span replaced; overlapping spans of several kinds become one."""
    out, upto = [], 0
    for kind, s, e in spans:
        if s >= upto:
            out += [text[upto:s], f"[{KINDS[kind].upper()}]"]
        upto = max(upto, e)
    return "".join([*out, text[upto:]])
