"""The training-data operators against brute force, and their edge cases."""

import hashlib
import random
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from segmatch.llm import ngram_join, packing, pii, sharding, suffixes, topk
from segmatch.llm.bytekit import shingle_sets
from segmatch.llm.decontaminate import PatternBlock, clean_words, find_items, scan_chunk, windows
from segmatch.llm.language import UNKNOWN, identify
from segmatch.llm.quality import pool_violators, score_quality
from segmatch.llm.tagger import Tagger, classes
from segmatch.llm.token_counts import PreTokenizer, count_tokens

#: Nulls, empty and blank texts, repeats, and columns whose names the operators use themselves.
EDGE = [(1, None), (2, ""), (3, "   \n"), (4, "One two three four five six seven eight nine ten eleven twelve."), (4, "One two three four five six seven eight nine ten eleven twelve."), (None, "a b"), (7, "x" * 5000), (8, "word " * 4000), (9, "mail a.b@c.example.org or +1 (743) 555-3824, 4381893557741609 at 10.0.0.255"), (10, "é日本 ß"), (11, "12 34")]


@pytest.fixture(scope="module")
def edge(spark):
    df = spark.createDataFrame(EDGE, "doc_id long, text string")
    return df.withColumn("id", F.lit(1)).withColumn("score", F.lit("s")).withColumn("uid", F.lit(2)).withColumn("lang", F.lit("en")).withColumn("n_bytes", F.lit(3)).withColumn("doc", F.lit(0)).withColumn("row", F.lit("r")).withColumn("key", F.lit(4))


@pytest.fixture(scope="module")
def none(edge):
    return edge.limit(0)


def docs(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def test_vocabulary_pieces_and_edges(spark, edge, none):
    from segmatch import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    got = count_tokens(edge, path).collect()
    want = sorted((i if i is not None else -1, len((t or "").encode()), len(tok.encode(t or "", add_special_tokens=False).ids)) for i, t in EDGE)
    assert sorted((r.doc_id if r.doc_id is not None else -1, r.n_bytes, r.n_tokens) for r in got) == want
    assert all(r.over_limit == (r.n_tokens > 2048) for r in got)
    assert sorted(r.n_tokens for r in count_tokens(edge, path, head=3).collect()) == sorted(w[2] for w in want)
    assert count_tokens(none, path).count() == 0
    tool, rng = PreTokenizer(path), random.Random(1)
    bits = ["a", "B", "é", "İ", "ß", "'s", "<|endoftext|>", "<|", " ", "\x1c", "1", "²", "日本", "Σ", "_", "#", "😀", "ﬁ"]
    for _ in range(400):
        text = "".join(rng.choice(bits) for _ in range(rng.randint(0, 10)))
        counts, special = tool.counts(text)
        assert special + sum(tool.pieces(k) * n for k, n in counts.items()) == len(tok.encode(text, add_special_tokens=False).ids)


def brute_hits(text, items, width):
    words = clean_words((text or "").encode())
    hit, found = set(), set()
    for item, body in items:
        for w in windows(body or "", width):
            need = w.split()
            for i in range(len(words) - len(need) + 1):
                if words[i : i + len(need)] == need:
                    hit |= set(range(i, i + len(need)))
                    found.add(item)
    return len(words), len(hit), found


def test_decontamination_against_brute_force(spark, edge, none):
    rng = random.Random(3)
    vocab = ["ab", "abc", "b", "ca", "é1", "x"]
    texts = [" ".join(rng.choice(vocab) for _ in range(rng.randint(0, 40))) for _ in range(60)]
    items = [(str(k), " ".join(rng.choice(vocab) for _ in range(rng.randint(0, 9)))) for k in range(15)]
    block = PatternBlock(items, 4)
    for text, (n, runs, found) in zip(texts, scan_chunk(block, [t.encode() for t in texts]), strict=True):
        covered = {x for a, b in runs for x in range(a, b)}
        assert (n, len(covered), found) == brute_hits(text, items, 4)
    bench = spark.createDataFrame([("a", "TWO, three; four five six seven eight nine ten eleven"), ("b", None), (None, "x"), ("c", "b"), ("a", "a")], "item_id string, text string")
    rows = find_items(edge, bench).collect()
    hits = {(r.doc_id, r.n_hit, r.n_items) for r in rows}
    assert len(rows) == len(EDGE) and (4, 10, 1) in hits and (None, 2, 2) in hits and (1, 0, 0) in hits
    assert all(r.items_sha256 == hashlib.sha256(",".join(r["items"]).encode()).hexdigest() for r in rows)
    assert find_items(none, bench).count() == 0 and find_items(edge, bench.limit(0)).where("contaminated").count() == 0


def test_several_pattern_blocks(spark, monkeypatch):
    from segmatch.llm import decontaminate

    monkeypatch.setattr(decontaminate, "ITEM_BYTES", 12)
    d = docs(spark, ["one two three", "four five", "one two four five"])
    bench = spark.createDataFrame([("p", "one two"), ("q", "four five"), ("r", "three")], "item_id string, text string")
    got = {r.doc_id: (r.n_hit, r["items"]) for r in find_items(d, bench).collect()}
    assert got == {0: (3, ["p", "r"]), 1: (2, ["q"]), 2: (4, ["p", "q"])}


def test_differencing():
    rng = random.Random(2)
    for k in (2, 3, 24):
        sizes = [rng.randint(1, 1000) for _ in range(300)]
        loads = [0] * k
        for size, part in zip(sizes, sharding.difference([[s] for s in sizes], k), strict=True):
            loads[part[0]] += size
        assert sum(loads) == sum(sizes) and max(loads) - min(loads) <= 20
    assert sorted(p[0] for p in sharding.difference([[8], [7], [6], [5], [4]], 2)) in ([0, 0, 0, 1, 1], [0, 0, 1, 1, 1])


def test_shards(spark, edge, none):
    rng = random.Random(4)
    texts = ["t" * rng.randint(0, 300) for _ in range(400)]
    rows = sharding.shard_rows(docs(spark, texts), shards=5).collect()
    loads, homes = defaultdict(int), defaultdict(set)
    for r in rows:
        assert r.size == len(texts[r.doc_id]) + 8 and r.text_crc32 == zlib.crc32(texts[r.doc_id].encode()) and r.law == "bytes"
        loads[r.shard] += r.size
        homes[texts[r.doc_id]].add(r.shard)
    assert len(loads) == 5 and max(loads.values()) - min(loads.values()) <= 20 and all(len(h) == 1 for h in homes.values())
    for s in range(5):
        assert sorted(r.slot for r in rows if r.shard == s) == list(range(sum(r.shard == s for r in rows)))
    assert sharding.shard_rows(edge).count() == len(EDGE) and sharding.shard_rows(none).count() == 0


def test_shards_in_levels(spark):
    groups = spark.createDataFrame([(bytes([k // 250, k % 250]), 1 + k % 97) for k in range(500)], "key binary, bytes long")
    got = sharding.assign_groups(groups, 4, per_task=20, fan_in=3).join(groups, "key").groupBy("shard").agg(F.sum("bytes").alias("b")).collect()
    assert len(got) == 4 and max(r.b for r in got) - min(r.b for r in got) <= 40


def test_boundaries_are_optimal():
    rng = random.Random(5)
    for _ in range(30):
        lengths = rng.sample(range(0, 30), rng.randint(1, 8))
        counts = [rng.randint(1, 9) for _ in lengths]
        k = rng.randint(1, 4)
        bounds, cost = packing.choose_boundaries(lengths, counts, k)
        pad = lambda bs: sum(c * (min(b for b in bs if b >= x) - x) for x, c in zip(lengths, counts, strict=True))
        from itertools import combinations

        top = max(lengths)
        best = min(pad([*some, top]) for n in range(min(k, len(lengths))) for some in combinations(sorted(set(lengths) - {top}), n))
        assert pad(bounds) == cost == best and len(bounds) <= k


def test_packing_loses_nothing(spark, edge, none):
    got = packing.pack(edge, max_len=1000, buckets=3, budget=2500).collect()
    total = defaultdict(int)
    for r in got:
        total[r.doc_id] += r.n_tokens
        assert r.n_tokens <= r.bucket_len
    want = defaultdict(int)
    for i, t in EDGE:
        want[i] += len(re.findall(r"\S+", t or ""))
    assert total == want and len({(r.bucket, r.batch, r.slot) for r in got}) == len(got)
    assert all((r.slot + 1) * max(1, r.bucket_len) <= max(2500, r.bucket_len) for r in got)
    assert packing.pack(none).count() == 0


def test_topk_against_brute_force(spark):
    rng = np.random.default_rng(6)
    vectors = [(int(i), rng.normal(size=8).astype(float).tolist()) for i in range(300)]
    vectors += [(301, None), (302, [float("nan")] * 8), (303, [None] * 8), (None, [1.0] * 8), (304, [1.0] * 3), (50, vectors[50][1]), (305, vectors[4][1]), (306, [])]
    df = spark.createDataFrame(vectors, "vec_id long, embedding array<double>").withColumn("v", F.lit(1)).withColumn("score", F.lit(0))
    used = [(i, [int(np.floor(256 * x)) for x in v]) for i, v in vectors if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    want = set()
    for i, q in used:
        if i % 50 == 0:
            s = sorted((-sum(a * b for a, b in zip(q, v, strict=False)), j) for j, v in used if j != i)[:5]
            want |= {(i, r + 1, j, -x) for r, (x, j) in enumerate(s)}
    assert set(map(tuple, topk.top_k(df, F.col("vec_id") % 50 == 0).collect())) == want
    assert topk.top_k(df.limit(0), F.col("vec_id") % 50 == 0).count() == 0


def test_index_stops_with_proof_only():
    rng = np.random.default_rng(7)
    v = rng.integers(-300, 300, (2000, 6))
    index = topk.ImpactIndex(np.arange(2000), v)
    for q in rng.integers(-300, 300, (40, 6)):
        ids, scores = index.search(q, -1, 5)
        s = v @ q
        best = np.lexsort((np.arange(2000), -s))[:5]
        assert ids.tolist() == best.tolist() and scores.tolist() == s[best].tolist()


def test_previous_factors():
    rng = np.random.default_rng(8)
    for _ in range(60):
        n = int(rng.integers(1, 30))
        s, r = rng.integers(0, 2, (n, 6)).astype(np.uint8), rng.integers(0, 6, n)
        want = [max([next((k for k in range(6) if s[i, k] != s[j, k]), 6) for j in range(n) if r[j] < r[i]], default=0) for i in range(n)]
        assert suffixes.longest_previous_factors(s, r).tolist() == want
        lo, hi = suffixes.smaller_neighbours(r)
        assert all(lo[i] == max([j for j in range(i) if r[j] < r[i]], default=-1) and hi[i] == min([j for j in range(i + 1, n) if r[j] < r[i]], default=n) for i in range(n))


def brute_repeats(rows, width=50):
    first = {}
    for i, t in rows:
        b = (t or "").encode()
        for k in range(len(b) - width + 1):
            w = b[k : k + width]
            first[w] = min(first.get(w, i), i)
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - width + 1):
            if first[b[k : k + width]] < i:
                gone[k : k + width] = True
        kept = bytes(c for c, g in zip(b, gone, strict=True) if not g)
        runs = int(gone[:1].sum()) + int((gone[1:] & ~gone[:-1]).sum())
        out.append((i, len(b), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def test_repeats_against_brute_force(spark, edge, none):
    rng = random.Random(9)
    parts = ["".join(rng.choice("abé ") for _ in range(rng.randint(20, 120))) for _ in range(12)]
    rows = [(i, "".join(rng.choice(parts) for _ in range(rng.randint(0, 5))) + str(rng.random())) for i in range(60)]
    rows += [(60, None), (61, ""), (62, "ab" * 400), (63, "ab" * 300), (64, rows[3][1]), (64, rows[5][1]), (65, rows[3][1])]
    got = suffixes.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).drop("kept")
    assert sorted(map(tuple, got.collect())) == brute_repeats(rows)
    assert suffixes.remove_repeats(edge).count() == len(EDGE) and suffixes.remove_repeats(none).count() == 0


def brute_groups(rows, width, sim):
    sets = {k: s for k, s in shingle_sets(__import__("pyarrow").array([t for _, t in rows]), width)}
    part = list(range(len(rows)))

    def find(x):
        while part[x] != x:
            x = part[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            x, y = sets[a], sets[b]
            if len(x) and len(y) and sim.linked(len(np.intersect1d(x, y)), len(x), len(y)):
                part[find(a)] = find(b)
    least = defaultdict(list)
    for k, (i, _) in enumerate(rows):
        if i is not None:
            least[find(k)].append(i)
    return sorted((i if i is not None else -1, len(sets[k]), min(least[find(k)], default=-1)) for k, (i, _) in enumerate(rows))


@pytest.mark.parametrize("width,similarity", [(3, (90, 100)), (5, (80, 100)), (2, (60, 100))])
def test_join_against_brute_force(spark, none, width, similarity):
    rng = random.Random(10)
    words = [f"w{k}" for k in range(60)]
    base = [[rng.choice(words) for _ in range(n)] for n in (3, 9, 12, 14, 20, 24, 60, 200)]
    rows = [(i, t) for i, t in EDGE]
    for i in range(100, 220):
        t = list(rng.choice(base))
        for _ in range(rng.randint(0, 3)):
            t[rng.randrange(len(t))] = rng.choice(words)
        rows.append((i, " ".join(t) if rng.random() < 0.9 else " ".join(t).upper()))
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("node", F.lit(1)).withColumn("root", F.lit(1))
    got = ngram_join.similar_groups(df, width=width, similarity=similarity).collect()
    want = brute_groups(rows, width, ngram_join.Similarity(*similarity))
    assert sorted((r.doc_id if r.doc_id is not None else -1, r.n_shingles, r.component_id if r.component_id is not None else -1) for r in got) == want
    assert ngram_join.similar_groups(none, width=width, similarity=similarity).count() == 0


def test_subsets_and_sketches():
    s = np.sort(np.random.default_rng(1).integers(0, 1 << 60, 9).astype(np.uint64))
    assert len(np.unique(ngram_join.subset_keys(s, 7), axis=0)) == 36
    assert ngram_join.subset_keys(s[:7], 7).tolist() in [[x] for x in ngram_join.subset_keys(s, 7).tolist()]
    assert (ngram_join.fold(ngram_join.sketch(s, 2), 0) == ngram_join.sketch(s, 0)).all()
    sim = ngram_join.Similarity(90, 100)
    assert sim.alone(8) and not sim.alone(10) and sim.overlap(10, 9) == 9 and sim.overlap(10, 10) == 10


BASE = [re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), re.compile(r"[0-9]([\x20-]?[0-9])+"), re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")]


def test_base_spans_are_the_patterns_matches():
    rng, good = random.Random(11), (lambda s: True, pii.good_ip, pii.good_card, pii.good_phone)
    bits = ["a", "@", ".", "1", "25", "+1 555 ", "(", ")", "-", " ", "x@y.com", "4381893557741609", "1.2.3.4", "é", "%"]
    for _ in range(3000):
        text = "".join(rng.choice(bits) for _ in range(rng.randint(0, 14)))
        want = [(k, m.start(), m.end()) for k, p in enumerate(BASE) for m in p.finditer(text) if good[k](m[0])]
        assert pii.base_spans(text) == sorted(want, key=lambda s: (s[1], s[0]))


def test_tagger_gradients_and_learning():
    t = Tagger(2, embed=3, hidden=4)
    t.p = {k: v.astype(np.float64) for k, v in t.p.items()}
    x = np.array([classes("a 12 b"), classes("1@b 22")])
    y = np.array([[0, 0, 1, 2, 0, 0], [1, 2, 2, 0, 3, 4]])
    _, grad = t.loss(x, y)
    rng = np.random.default_rng(0)
    for name, g in grad.items():
        at = tuple(rng.integers(0, d) for d in g.shape)
        was, e = t.p[name][at], 1e-5
        t.p[name][at] = was + e
        up = t.loss(x, y)[0]
        t.p[name][at] = was - e
        low = t.loss(x, y)[0]
        t.p[name][at] = was
        assert g[at] == pytest.approx((up - low) / (2 * e), rel=0.05, abs=2e-3), name
    tagger = pii.train([], ["plain words of a text without any number in it at all, yes"], extra=900)
    found = pii.find_all(tagger, ["order 12 4381893557741609 ok", "call (555) 123-4567 now", "no numbers here"])
    assert [len(b) for b, _ in found] == [0, 0, 0] and found[2][1] == [] and len(found[0][1]) + len(found[1][1]) >= 1


def test_pii_edges(spark, edge, none):
    rows = pii.find_pii(edge, redact=True).collect()
    by = {r.doc_id: r for r in rows}
    assert len(rows) == len(EDGE) and by[9].n_email == by[9].n_phone == by[9].n_card == 1 and by[9].n_ip == 1
    assert by[9].redacted == "mail [EMAIL] or [PHONE], [CARD] at [IP]" and by[1].spans == "" and by[1].base_sha256 == hashlib.sha256(b"").hexdigest()
    assert pii.find_pii(none).count() == 0


def test_language(spark, edge, none, sf01):
    d = spark.read.parquet(f"{sf01}/documents.parquet")
    held = F.crc32(F.col("doc_id").cast("string")) % 4 == 2
    got = identify(d, ~held, sample=400, landmarks=40).join(d.select("doc_id", "lang"), "doc_id").where(held)
    assert got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double"))).first()[0] > 0.97
    rows = {r.doc_id: r for r in identify(edge, F.lit(True)).collect()}
    assert rows[1].lang_pred == rows[2].lang_pred == rows[11].lang_pred == UNKNOWN and rows[4].lang_pred == "en" and 0 <= rows[4].score <= 1
    assert identify(none, F.lit(True)).count() == 0 and {r.lang_pred for r in identify(edge, F.lit(False)).collect()} == {UNKNOWN}


def test_quality(spark, edge, none, sf01):
    d, labels = spark.read.parquet(f"{sf01}/documents.parquet"), spark.read.parquet(f"{sf01}/labels.parquet")
    held = F.crc32(F.col("doc_id").cast("string")) % 3 == 1
    got = score_quality(d, labels, ~held).join(labels, "doc_id").where(held)
    assert got.agg(F.avg((F.col("predicted") == F.col("quality")).cast("double"))).first()[0] > 0.9
    odd = spark.createDataFrame([(4, 1), (4, 1), (4, 0), (None, 1), (7, None), (8, 0)], "doc_id long, quality int")
    rows = score_quality(edge, odd, F.lit(True)).collect()
    assert len(rows) == len(EDGE) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in rows)
    assert score_quality(none, odd, F.lit(True)).count() == 0 and {r.score for r in score_quality(edge, odd.limit(0), F.lit(True)).collect()} == {0.5}


def test_isotonic_fit():
    total, ones = np.array([1, 2, 1, 3]), np.array([1, 0, 1, 1])
    assert pool_violators(total, ones).tolist() == pytest.approx([1 / 3, 1 / 3, 0.5, 0.5])


def test_hot_keys_are_joined_without_a_shuffle(spark):
    from segmatch.llm.common import join_totals, stage

    rows = stage(spark.range(3000).select("id", F.when(F.col("id") % 3 == 0, F.lit(-1)).otherwise(F.col("id") % 700).alias("key")), "rows")
    totals = stage(rows.groupBy("key").agg(F.count("*").alias("n"), F.min("id").alias("least")), "totals")
    got = sorted(tuple(r) for r in join_totals(rows, totals, "key", "n").select("id", "least").collect())
    want = sorted(tuple(r) for r in rows.join(totals, "key").select("id", "least").collect())
    assert got == want


def test_many_null_ids_keep_their_own_marks(spark):
    words = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron"
    rows = [(1, words + " one")] + [(None, f"{i} {words} and {i} more {i * i}") for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = suffixes.remove_repeats(df, keep_text=True).where("doc_id is null").collect()
    assert sorted(bytes(r.kept).decode() for r in got) == sorted(f"{i} and {i} more {i * i}" for i in range(300))


def test_equal_ids_are_ranked_without_gaps(spark):
    from segmatch.llm.common import gapless_rank, stage

    df = stage(spark.range(500).select(F.lit(None).cast("long").alias("id"), (F.col("id") % 2).alias("g")), "equal")
    got = gapless_rank(df, "g", ["id"], "r").collect()
    for g in (0, 1):
        assert sorted(r.r for r in got if r.g == g) == list(range(250))


def test_shift_search_on_items_that_share_windows():
    rng = random.Random(12)
    vocab = ["alpha", "b", "gamma", "the", "naïve", "9"]
    for width in (1, 2, 10):
        items = [(f"i{k % 9}", " ".join(rng.choice(vocab) for _ in range(rng.randint(0, 25)))) for k in range(20)]
        texts = [" ".join(rng.choice(vocab) for _ in range(rng.randint(0, 60))) for _ in range(30)] + [items[3][1], items[5][1] + " " + items[6][1]]
        block = PatternBlock(items, width)
        for text, (n, runs, found) in zip(texts, scan_chunk(block, [t.encode() for t in texts]), strict=True):
            assert (n, len({x for a, b in runs for x in range(a, b)}), found) == brute_hits(text, items, width)


def test_vocabulary_files_that_split_otherwise(tmp_path):
    """The short way is taken for the split it was made for only."""
    import json

    from segmatch import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    assert PreTokenizer(path).simple
    spec = json.load(open(path))
    spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"] = r"\p{N}+|[^\s\p{N}]+"
    spec["added_tokens"][0]["content"] = "[start]"
    other = tmp_path / "other.json"
    other.write_text(json.dumps(spec))
    tool, tok = PreTokenizer(str(other)), Tokenizer.from_file(str(other))
    assert not tool.simple
    for text in ("it's 1234 words, don't", "[start] a <|endoftext|>b", "É 12"):
        counts, special = tool.counts(text)
        assert special + sum(tool.pieces(k) * n for k, n in counts.items()) == len(tok.encode(text, add_special_tokens=False).ids)
    spec["pre_tokenizer"] = {"type": "Whitespace"}
    other.write_text(json.dumps(spec))
    with pytest.raises(ValueError):
        PreTokenizer(str(other))
