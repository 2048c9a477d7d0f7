"""Each text operator against a brute-force version, and on odd rows."""

import itertools
import random
import re
import textwrap
import tracemalloc
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from graph_rules.llm import decontaminate, language_id, licenses, line_dedup, near_dedup, packing, pii, quality_rules, quality_score, sharding
from graph_rules.llm.text_stats import COUNTS, count_texts
from graph_rules.llm.words import chunks, shingle_sets

WORD = re.compile(r"[^\x20\x09-\x0D]+")
ROWS_IN_ODD = 10


def lowered(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")


def shingles(text, width=5):
    w = WORD.findall(lowered(text))
    return {tuple(w[i: i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()


def rows(df):
    return df.collect()


# ---- words and counts ----


def test_word_sets_match_python():
    rng = random.Random(2)
    texts = ["", None, "a", "A b\tc\x0bd\x0ce f", "é É à", "x" * 5000] + ["".join(rng.choice("abAB \n\té😀#") for _ in range(rng.randint(0, 120))) for _ in range(300)]
    for size in (40, 1 << 20):
        got = {i: len(s) for c in chunks(pa.array(texts), size) for i, s in shingle_sets(c)}
        assert got == {i: len(shingles(t)) for i, t in enumerate(texts)}
    a, b = (next(s for _, s in shingle_sets(next(chunks(pa.array([t]))))) for t in ("One two THREE four five six", "zero one two three four five six"))
    assert len(np.intersect1d(a, b)) == 2



def test_counting_takes_little_memory_beside_the_batch():
    texts = pa.array(["some words of a text and 1 number\n" * 300] * 800)  # 8 MB
    for c in chunks(pa.array(["x"])):
        count_texts(c)
    tracemalloc.start()
    for c in chunks(texts):
        count_texts(c)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 96 << 20


def test_counts_match_python():
    rng = random.Random(3)
    texts = ["", None, "\n\n", "a b c d e a b c d e", "l\nl\n \n l"] + ["".join(rng.choice("ab \n#é") for _ in range(rng.randint(0, 200))) for _ in range(300)]
    got = np.concatenate([count_texts(c) for c in chunks(pa.array(texts))])
    for t, g in zip(texts, got, strict=True):
        t = t or ""
        w, lines = WORD.findall(t), [x for x in t.split("\n") if WORD.search(x)]
        windows = defaultdict(list)
        for i in range(len(w) - 4):
            windows[tuple(w[i: i + 5])].append(i)
        again = {j for v in windows.values() if len(v) > 1 for i in v for j in range(i, i + 5)}
        assert dict(zip(COUNTS[:5], g[:5], strict=True)) == dict(n_words=len(w), word_chars=sum(map(len, w)), n_symbols=sum(c in "#*$%&|<>" for c in t),
                                                                  n_dup_lines=len(lines) - len(set(lines)), n_repeat_words=len(again))


# ---- 1 quality score ----


def test_quality_score_learns(spark, odd, nothing):
    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    got = quality_score.score_quality(docs, labels.where(~language_id.held_out())).join(labels, "doc_id").where(language_id.held_out()).collect()
    right = sum((r["score"] >= 0.7) == (r["quality"] == 1) for r in got) / len(got)
    assert right > 0.95
    assert all(0 <= r["score"] <= 1 for r in rows(quality_score.score_quality(odd, labels))) and rows(quality_score.score_quality(odd, labels.limit(0)))[0]["score"] == 0.5
    assert rows(quality_score.score_quality(nothing, labels)) == []


def test_additive_model_finds_pairs():
    rng = np.random.default_rng(0)
    x = rng.random((3000, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    m = quality_score.AdditiveModel().fit(x, y)
    assert ((m.score(x) > 0.5) == (y > 0)).mean() > 0.95 and (0, 1) in m.pairs


def test_additive_scores_by_brute_force():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(400, 4))
    m = quality_score.AdditiveModel().fit(x, (x[:, 0] + x[:, 1] * x[:, 2] > 0).astype(float))
    for row, score in zip(x[:50], m.score(x[:50]), strict=True):
        cell = lambda edges, value: sum(e < value for e in edges)
        total = m.base + sum(m.tables[i][cell(m.edges[i], row[i])] for i in range(4))
        total += sum(t[cell(m.coarse[i], row[i]), cell(m.coarse[j], row[j])] for (i, j), t in m.pairs.items())
        assert abs(score - 1 / (1 + np.exp(-total))) < 1e-9


# ---- 2 packing ----


def test_packing_round_trip(spark, odd, nothing):
    from graph_rules import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    slow = Tokenizer.from_file(path)
    docs = odd.select("doc_id", "text").unionByName(spark.createDataFrame([(100, "special <|endoftext|> inside  \n"), (101, "word " * 2047), (102, "z")], "doc_id bigint, text string"))
    got = rows(packing.pack_documents(docs, path, with_ids=True))
    windows, by_doc = defaultdict(list), defaultdict(list)
    for r in got:
        assert zlib.crc32(bytes(r["ids"])) == r["ids_crc32"] and len(r["ids"]) == 4 * r["length"]
        windows[r["sequence_id"]].append((r["offset"], r["length"]))
        by_doc[r["doc_id"]].append(r)
    for pieces in windows.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= packing.CAPACITY
    for r in docs.dropDuplicates().collect():
        want = [*slow.encode(r["text"] or "", add_special_tokens=False).ids, 0]
        pieces = sorted((p["piece"], p["start"], bytes(p["ids"])) for p in by_doc[r["doc_id"]])
        unique = sorted(set(pieces))
        assert np.frombuffer(b"".join(p[2] for p in unique), "<u4").tolist() == want
        assert all(len(p[2]) == 4 * packing.CAPACITY for p in unique[1:])
    assert rows(packing.pack_documents(nothing, path)) == []
    assert packing.sequences(spark.createDataFrame(got)).count() == len(windows)


@pytest.mark.parametrize("seed", range(6))
def test_plan_places_everything_once(seed):
    rng = random.Random(seed)
    capacity = rng.choice([8, 20, 64, 300])
    counts = Counter(min(capacity, 1 + int(rng.expovariate(3 / capacity))) for _ in range(rng.randint(1, 3000)))
    plan = packing.Plan(dict(counts), capacity)
    spans, ranks = defaultdict(list), defaultdict(list)
    for n, lo, hi, window, offset in plan.rows:
        ranks[n].append((lo, hi))
        for k in range(hi - lo):
            spans[window + k].append((offset, n))
    for n, parts in ranks.items():
        parts.sort()
        assert parts[0][0] == 0 and parts[-1][1] == counts[n] and all(a[1] == b[0] for a, b in zip(parts, parts[1:], strict=False))
    for s in spans.values():
        at = 0
        for offset, n in sorted(s):
            assert offset == at
            at += n
        assert at <= capacity
    total = sum(n * c for n, c in counts.items())
    assert len(spans) == plan.windows <= -(-total // capacity) * 1.1 + 2


@pytest.mark.parametrize("seed", range(20))
def test_plan_misses_no_complement(seed):
    class Exact(packing.Plan):
        def _best_fit(self):
            pass

    rng = random.Random(seed)
    capacity = rng.choice([10, 24, 60])
    counts = Counter(rng.randint(1, capacity) for _ in range(rng.choice([3, 8, 30, 200])))
    left = Exact(dict(counts), capacity).left
    there = [n for n in range(1, capacity + 1) if left[n]]
    for k in (1, 2, 3, 4):
        for combo in itertools.combinations_with_replacement(there, k):
            assert sum(combo) != capacity or any(left[x] < combo.count(x) for x in combo)


# ---- 3 sharding ----


def test_shards(spark, odd, nothing, small):
    got = rows(sharding.shuffle_into_shards(odd, shards=4, bucket_bytes=64))
    assert len(got) == ROWS_IN_ODD and Counter(r["text"] for r in got) == Counter(r["text"] for r in odd.collect())
    for df, shards, bucket in ((odd, 4, 64), (odd, 24, 1 << 20), (small, 24, 20_000)):
        by = defaultdict(list)
        for r in rows(sharding.shuffle_into_shards(df, shards, bucket_bytes=bucket).select("shard", "slot")):
            by[r["shard"]].append(r["slot"])
        sizes = [len(by[s]) for s in range(shards)]
        assert max(sizes) - min(sizes) <= 1 and all(sorted(v) == list(range(len(v))) for v in by.values())
    clash = small.withColumn("__h", F.lit("a")).withColumn("__B", F.lit("b")).withColumn("__first", F.lit("c"))
    assert sorted(sharding.shuffle_into_shards(clash, 3).columns) == sorted([*clash.columns, "size", "shard", "slot"]) and sharding.shuffle_into_shards(clash, 3).where("__h = 'a'").count() == clash.count()
    order = [r["doc_id"] for r in rows(sharding.shuffle_into_shards(small, 1, bucket_bytes=20_000).orderBy("slot"))]
    assert order != sorted(order)
    assert rows(sharding.shuffle_into_shards(nothing)) == []


# ---- 4 line dedup ----


def brute_lines(rows_):
    strip = lambda x: lowered(x.strip(" \t\n\x0b\x0c\r"))
    holders = defaultdict(set)
    for d, t in rows_:
        for x in (t or "").split("\n"):
            if len(strip(x)) >= 40:
                holders[strip(x)].add(d)
    low = lambda d: -1 if d is None else d
    return [(d, len((t or "").split("\n")), "\n".join(x for x in (t or "").split("\n") if not (len(holders.get(strip(x), ())) >= 5 and d != max(holders[strip(x)], key=low)))) for d, t in rows_]


@pytest.mark.parametrize("options", [{}, {"filter_bytes": 0, "table_bytes": 0}, {"slice_hashes": 3, "table_bytes": 0}])
def test_line_dedup(spark, odd, nothing, options):
    rng = random.Random(4)
    pool = [f"  Shared line number {i} which is certainly long enough {'x' * 10}\t" for i in range(8)]
    data = [(i if i else None, "\n".join(rng.choice([*pool, f"own line {i} {j} that nobody else has in the whole table"]) for j in range(rng.randint(0, 8)))) for i in range(60)]
    data += [data[5], (61, pool[0].upper()), (62, None)]
    df = spark.createDataFrame(data, "doc_id bigint, text string")
    got = [(r["doc_id"], r["n_lines"], r["text"]) for r in rows(line_dedup.drop_repeated_lines(df, **options))]
    assert Counter(got) == Counter(brute_lines(data))
    clash = df.withColumn("__id", F.lit("a")).withColumn("__drop", F.lit("b")).withColumn("__new", F.lit("c"))
    assert Counter((r["doc_id"], r["n_lines"], r["text"]) for r in rows(line_dedup.drop_repeated_lines(clash, **options)) if (r["__id"], r["__drop"], r["__new"]) == ("a", "b", "c")) == Counter(got)
    assert len(rows(line_dedup.drop_repeated_lines(odd, **options))) == ROWS_IN_ODD and rows(line_dedup.drop_repeated_lines(nothing, **options)) == []


def test_bloom_pair():
    rng = np.random.default_rng(1)
    h = rng.integers(0, 2**63, 5000, dtype=np.uint64)
    twice, hits = line_dedup.twice_seen([(h[:3000], np.zeros(3000, bool)), (h[2000:], np.arange(3000) == 2999)])
    assert set(h[2000:3000].tolist()) | {int(h[-1])} <= set(hits.tolist()) and twice.has(hits).all() and len(hits) < 1200


# ---- 5 quality rules ----


def test_quality_rules(spark, odd, nothing):
    rng = random.Random(5)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 9))) for _ in range(300)]
    clean = lambda: " ".join(rng.choice(vocabulary) for _ in range(rng.randint(30, 200))) + "."
    noise = lambda: " ".join(rng.choice(vocabulary) + rng.choice(("***", "$$$", "###")) for _ in range(80))
    data = [(i, clean() if i % 10 else noise(), "en", f"s{i % 2}", 0) for i in range(800)]
    got = {r["doc_id"]: r for r in rows(quality_rules.apply_quality_rules(spark.createDataFrame(data, "doc_id bigint, text string, lang string, source string, n int"), min_group=100))}
    assert not any(got[i]["kept"] for i in range(0, 800, 10)) and np.mean([got[i]["kept"] for i in range(800) if i % 10]) > 0.98
    assert not any(r["kept"] for r in rows(quality_rules.apply_quality_rules(odd)) if r["base_failed"])
    assert len(rows(quality_rules.apply_quality_rules(odd))) == ROWS_IN_ODD and rows(quality_rules.apply_quality_rules(nothing)) == []


def test_quality_rules_reject_in_every_direction(spark):
    rng = random.Random(15)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 9))) for _ in range(300)]
    clean = lambda: "\n".join(" ".join(rng.choice(vocabulary) for _ in range(rng.randint(4, 12))) for _ in range(rng.randint(4, 20))) + "."
    dump = lambda: " ".join("".join(rng.choice("0123456789abcdef") for _ in range(rng.randint(40, 60))) for _ in range(60))
    letters = lambda: " ".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(120))
    pairs = [f"{rng.choice(vocabulary)} {rng.choice(vocabulary)}" for _ in range(40)]
    lines = lambda: "\n".join(rng.choice(pairs) for _ in range(150))
    kinds = [dump, letters, lines]
    data = [(i, kinds[i // 30 % 3]() if i % 30 == 0 else clean(), "en", "s") for i in range(900)]
    got = {r["doc_id"]: r for r in rows(quality_rules.apply_quality_rules(spark.createDataFrame(data, "doc_id bigint, text string, lang string, source string")))}
    odd_ones = range(0, 900, 30)
    assert not any(got[i]["base_failed"] or got[i]["kept"] for i in odd_ones)
    assert np.mean([got[i]["kept"] for i in range(900) if i % 30]) > 0.98


def exact_mcd(x, v):
    """The estimate by sorting all rows at every step, no bins."""
    usual, h, best = np.diag(np.median(v, axis=0)), quality_rules.SHARE, None
    for start in (0, 1):
        q = np.percentile(x, [25, 50, 75], axis=0)
        center, scatter = (q[1], np.diag(np.square((q[2] - q[0]) / 1.349))) if start == 0 else (x.mean(axis=0), np.cov(x.T, bias=True))
        for _ in range(100):
            d = np.einsum("ij,jk,ik->i", x - center, np.linalg.inv(scatter + usual), x - center)
            near = x[np.argsort(d, kind="stable")[: int(np.ceil(h * len(x)))]]
            center, scatter = near.mean(axis=0), quality_rules.consistency(h) * np.cov(near.T, bias=True)
        size = np.linalg.slogdet(scatter + usual)[1]
        best = (size, center, scatter) if best is None or size < best[0] else best
    _, center, scatter = best
    tile = lambda a: np.broadcast_to(a.ravel(), (len(x), a.size))
    near = x[quality_rules.squared_distances(tile(center), tile(scatter), x, v) <= quality_rules.REWEIGHT]
    center, scatter = near.mean(axis=0), quality_rules.consistency(0.975) * np.cov(near.T, bias=True)
    return quality_rules.squared_distances(tile(center), tile(scatter), x, v)


def test_robust_estimate_against_sorting(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("lang = 'en'").withColumn("source", F.lit("one"))
    got = {r["doc_id"]: r["distance"] for r in rows(quality_rules.apply_quality_rules(docs)) if not r["base_failed"]}
    counts = quality_rules.text_counts(docs)
    xs = rows(counts.select("doc_id", F.array(*quality_rules.vector()).alias("x"), F.array(*quality_rules.noise()).alias("v")).where(F.col("doc_id").isin(list(got))))
    want = exact_mcd(np.array([r["x"] for r in xs]), np.array([r["v"] for r in xs]))
    have = np.array([got[r["doc_id"]] for r in xs])
    assert ((want > quality_rules.CUT) == (have > quality_rules.CUT)).mean() > 0.99 and np.median(np.abs(have / want - 1)) < 0.1
    assert abs(quality_rules.chi2_cdf(quality_rules.CUT, 6) - 0.999) < 1e-9 and abs(quality_rules.consistency(0.75) - 1.3616) < 1e-3


# ---- 6 decontamination ----


def test_contained_items(spark, odd, nothing):
    rng = random.Random(6)
    w = [f"w{i}" for i in range(60)]
    items = [(i, " ".join(rng.choice(w) for _ in range(n))) for i, n in enumerate([1, 3, 5, 6, 12, 30, 60, 200])] + [(90, None), (91, " \n "), (0, "w1"), (None, "w5 w6 w7 w8 w9 w10")]
    docs = []
    for i in range(120):
        body = [rng.choice(w) for _ in range(rng.randint(0, 400))]
        passage = (rng.choice(items)[1] or "").upper().split()
        for _ in range(rng.randint(0, max(1, len(passage) // 12))):
            if passage:
                passage[rng.randrange(len(passage))] = "changed"
        at = rng.randint(0, len(body))
        docs.append((i, " \t".join(body[:at] + passage + body[at:])))
    docs += [docs[0], (None, items[5][1]), (200, None)]
    want = Counter()
    for d, t in docs:
        words = WORD.findall(lowered(t))
        for i, x in set(items):
            own = WORD.findall(lowered(x))
            if not own:
                continue
            k = min(5, len(own))
            a, b = ({tuple(z[j: j + k]) for j in range(len(z) - k + 1)} for z in (own, words))
            if 100 * len(a & b) >= 75 * len(a):
                want[d, i, len(a), len(a & b)] += 1
    df, it = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    for block in (1 << 20, 300):
        got = Counter((r["doc_id"], r["item_id"], r["n_item_shingles"], r["n_shared"]) for r in rows(decontaminate.contained_items(df, it, block_bytes=block)))
        assert got == want
    assert rows(decontaminate.contained_items(odd, it.limit(0))) == [] and rows(decontaminate.contained_items(nothing, it)) == []
    rows(decontaminate.contained_items(odd, it))


# ---- 7 near-dedup ----


def brute_components(data):
    sets = [(d, shingles(t)) for d, t in data]
    root = {d: d for d, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, (a, s) in enumerate(sets):
        for b, t in sets[:i]:
            if s and t and 100 * len(s & t) >= 75 * len(s | t):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {d: find(d) for d, _ in sets}


def test_near_duplicates(spark, odd, nothing):
    rng = random.Random(8)
    w = [f"t{i}" for i in range(500)]
    data = []
    for g in range(12):
        base = [rng.choice(w) for _ in range(rng.choice([6, 9, 20, 60, 150]))]
        for _ in range(rng.randint(1, 9)):
            t = list(base)
            for _ in range(rng.randint(0, max(1, len(t) // 25))):
                t[rng.randrange(len(t))] = rng.choice(w)
            data.append((len(data), " ".join(t)))
    data += [(len(data) + i, "a b c") for i in range(3)] + [(300, "A  b\nC"), (301, "a b"), (302, ""), (303, None)]
    got = rows(near_dedup.near_duplicates(spark.createDataFrame(data, "doc_id bigint, text string")))
    assert {r["doc_id"]: r["component_id"] for r in got} == brute_components(data)
    assert {r["doc_id"]: r["n_shingles"] for r in got} == {d: len(shingles(t)) for d, t in data}
    small_blocks = rows(near_dedup.near_duplicates(spark.createDataFrame(data, "doc_id bigint, text string"), block=2))
    assert {r["doc_id"]: r["component_id"] for r in small_blocks} == brute_components(data)
    got = rows(near_dedup.near_duplicates(odd))
    assert len(got) == ROWS_IN_ODD and [r["component_id"] for r in got if r["doc_id"] == 5] == [4] and all(r["kept"] for r in got if r["doc_id"] in (None, 7))
    assert rows(near_dedup.near_duplicates(nothing)) == []


def test_signature_estimates_similarity():
    oph = near_dedup.OnePermutation(64, 4)
    rng = np.random.default_rng(0)
    for n in (3, 40, 2000):
        pool = rng.permutation(np.unique(rng.integers(0, 2**63, 2 * n, dtype=np.uint64)))
        a, b = np.sort(pool[: int(1.5 * n)]), np.sort(pool[int(0.25 * n):])
        true = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
        assert abs((oph.signature(a) == oph.signature(b)).mean() - true) < (0.25 if n < 10 else 0.12)


# ---- 8 language ----


def test_language(spark, odd, nothing):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.train(docs.where(~language_id.held_out()))
    got = rows(language_id.identify(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where(language_id.held_out()))
    assert np.mean([r["lang_pred"] == r["lang"] for r in got]) > 0.97
    odd_rows = {r["doc_id"]: r for r in rows(language_id.identify(odd, model))}
    assert all(odd_rows[i]["lang_pred"] == "und" and odd_rows[i]["score"] == 0 for i in (1, 2, 3)) and 0 < odd_rows[4]["score"] <= 1
    assert {r["lang_pred"] for r in rows(language_id.identify(odd, language_id.train(nothing)))} == {"und"}
    assert rows(language_id.identify(nothing, model)) == []


def test_language_model_by_brute_force(spark):
    data = [(i, "abc abd" if i % 2 else "xyz xya", "aa" if i % 2 else "bb") for i in range(40)]
    langs, matrix = language_id.train(spark.createDataFrame(data, "doc_id bigint, text string, lang string"), buckets=256)
    counts = {k: Counter() for k in ("aa", "bb")}
    for _, t, k in data:
        for _, bucket in language_id.ngram_buckets([t], 256):
            counts[k].update(bucket.tolist())
    for i, k in enumerate(langs):
        total = sum(counts[k].values()) + language_id.SMOOTHING * 256
        assert np.allclose(matrix[i], [np.log((counts[k][b] + language_id.SMOOTHING) / total) for b in range(256)], atol=1e-5)
    text = "abx yzd"
    scores = [sum(float(row[b]) for _, bs in language_id.ngram_buckets([text], 256) for b in bs) for row in matrix]
    best, prob = language_id.score_texts([text], matrix)
    assert best[0] == int(np.argmax(scores)) and abs(prob[0] - 1 / sum(np.exp(np.array(scores) - max(scores)))) < 1e-6


# ---- 9 personal data ----


def luhn(s):
    return sum(d if i % 2 == 0 else 2 * d - 9 * (d > 4) for i, d in enumerate(map(int, reversed(s)))) % 10 == 0


def brute_pii(t):
    found = []
    patterns = (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]")
    for k, p in enumerate(patterns):
        for m in re.finditer(p, t or ""):
            digits = re.sub("[^0-9]", "", m[0])
            if (True, k == 1 and all(int(x) <= 255 for x in m[0].split(".")), 14 <= len(digits) <= 19 and luhn(digits), 10 <= len(digits) <= 15)[k]:
                found.append((m.start(), k, m.end()))
    return sorted(found)


def test_pii_base(spark, odd, nothing):
    rng = random.Random(9)
    texts = [None, "", "a@b.c_d@e.f", "x@y@z.com", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111", "😀 a.b@c-d.e 9.9.9.9", "1" * 3000 + ".1.1.1", "a" * 20000 + "@b.c", "9" * 5000, "a@b" + ".c" * 6000, "1 2" * 4000]
    texts += ["".join(rng.choice("ab1.2@+-_% ()3 9😀é") for _ in range(rng.randint(1, 80))) for _ in range(600)]
    got = {r["doc_id"]: [tuple(s) for s in r["base"]] for r in rows(pii.extract(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")))}
    assert got == {i: brute_pii(t) for i, t in enumerate(texts)}
    assert len(rows(pii.extract(odd))) == ROWS_IN_ODD and rows(pii.extract(nothing)) == []


def test_pii_bootstraps_contexts(spark):
    data = [(i, f"some words here call me at +1 (743) 555-{3000 + i} thanks") for i in range(12)] + [(50, "and then call me at 743-5557788 thanks"), (51, "the order number is 743-5557788x now")]
    got = {r["doc_id"]: [tuple(s) for s in r["added"]] for r in rows(pii.extract(spark.createDataFrame(data, "doc_id bigint, text string")))}
    assert got[50] == [(20, 3, 31)] and got[51] == [] and not any(got[i] for i in range(12))


def test_pii_candidates_of_other_shapes(spark):
    data = [(i, f"some words here call me at +1 (743) 555-{3000 + i} thanks") for i in range(12)]
    data += [(50, "please call me at (743) 555-7788 soon"), (51, "you may call me at 06 12 34 56 78 today"), (52, "nothing at 12 34 here")]
    data += [(100 + i, f'set token = "{i:040x}" now') for i in range(1, 9)] + [(120, 'set token = "Zq81-77x/secret9" now'), (121, "a commit 00000000000000000000000000000000000000ff was made")]
    data += [(200 + i, f"write to user{i}@site{i}.org for help") for i in range(8)] + [(220, "write to jane at host dot org for help")]
    text = dict(data)
    got = {r["doc_id"]: {(pii.ALL_KINDS[k], text[r["doc_id"]][a:b]) for a, k, b in r["added"]} for r in rows(pii.extract(spark.createDataFrame(data, "doc_id bigint, text string")))}
    assert got[50] == {("phone", "(743) 555-7788")} and got[51] == {("phone", "06 12 34 56 78")} and not got[52] and not got[121]
    assert got[120] == {("secret", "Zq81-77x/secret9")} and all(got[100 + i] == {("secret", f"{i:040x}")} for i in range(1, 9))
    assert got[220] == {("email", "jane at host dot org")} and not any(got[i] for i in (*range(12), *range(200, 208)))


def test_pii_finds_held_out_keys(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    want = {(r["doc_id"], m.start(1), m.end(1)) for r in docs.collect() for m in re.finditer(r'(?i)token = "([0-9a-f]{40})"', r["text"] or "")}
    got = {(r["doc_id"], a, b) for r in rows(pii.extract(docs, seeds=F.crc32("value") % 4 != 2)) for a, k, b in r["added"] if k == 4}
    assert want and len(got & want) >= 0.9 * len(want) and len(got - want) <= 0.05 * len(want)


def brute_graph(edges, rounds, support, confident):
    known = {v: k for _, v, k in edges if k}
    links = {(p, v) for p, v, _ in edges}
    best = {}
    for _ in range(rounds):
        best = {}
        for p in {p for p, _ in links}:
            values = [known.get(v) for q, v in links if q == p]
            n, kind = max((values.count(k), k) for k in pii.ALL_KINDS)
            if n >= support and n / (len(values) + 1) >= confident:
                best[p] = (kind, n / (len(values) + 1))
        scores = defaultdict(lambda: 1.0)
        for p, v in links:
            if p in best:
                scores[v, best[p][0]] *= 1 - best[p][1]
        for (v, k), miss in scores.items():
            if 1 - miss >= confident and known.get(v, "") < k:
                known[v] = k
    return best


def test_pattern_graph_by_brute_force(spark):
    rng = random.Random(12)
    edges = [(f"p{rng.randrange(12)}", f"v{rng.randrange(60)}") for _ in range(300)]
    kind = {f"v{i}": "phone" for i in range(0, 60, 2)} | {f"v{i}": "card" for i in range(0, 60, 10)}
    edges = [(p, v, kind.get(v)) for p, v in edges if not (p < "p3" and v not in kind)]
    for rounds in (1, 3):
        got = {r["pattern"]: (r["kind"], round(r["confidence"], 9)) for r in rows(pii.score_graph(spark.createDataFrame(edges, "pattern string, value string, kind string"), rounds, 3, 0.5))}
        want = {p: (k, round(c, 9)) for p, (k, c) in brute_graph(edges, rounds, 3, 0.5).items()}
        assert got.keys() == want.keys() and {p: c for p, (_, c) in got.items()} == {p: c for p, (_, c) in want.items()}


def test_a_value_at_the_threshold_becomes_known(spark):
    links = [("a", "v1", "phone"), ("a", "v2", "phone"), ("a", "v3", "phone"), ("a", "u", None)]  # 3 of 4 and one unknown more: 0.6
    links += [("b", "v1", "phone"), ("b", "v2", "phone"), ("b", "u", None)]  # three known only once u is
    edges = spark.createDataFrame(links, "pattern string, value string, kind string")
    assert {r["pattern"] for r in rows(pii.score_graph(edges, 1))} == {"a"}
    assert {r["pattern"] for r in rows(pii.score_graph(edges, 2))} == {"a", "b"}


# ---- 10 licences ----


def test_licenses(spark, odd, nothing):
    data = [(1, "Released under the MIT License.", "/p/a/x.txt"), (2, "plain words", "/p/a/b/c/y.txt"), (3, "intro\nLicensed under the Apache License, Version 2.0.\n", "/p/a/LICENSE"),
            (4, "plain", "/q/z.txt"), (5, None, None), (6, "My favourite license story is long and has nothing to do with any known text at all", "/q/w.txt"),
            (7, "This work is licensed under the GNU General Public License, version 3.", "/p/COPYING"), (8, "nothing", "/p/k.txt"), (9, "Licensed under CC BY-NC 4.0.", "/r/s"), (8, "nothing", "/p/k.txt")]
    got = {r["doc_id"]: (r["license"], r["basis"]) for r in rows(licenses.scan_licenses(spark.createDataFrame(data, "doc_id bigint, text string, path string")))}
    assert got == {1: ("MIT", "header"), 2: ("Apache-2.0", "inherited"), 3: ("Apache-2.0", "file"), 4: (None, "none"), 5: (None, "none"), 6: (None, "none"),
                   7: ("GPL-3.0", "file"), 8: ("GPL-3.0", "inherited"), 9: ("CC-BY-NC-4.0", "header")}
    assert len(rows(licenses.scan_licenses(odd, path_col=None))) == ROWS_IN_ODD and rows(licenses.scan_licenses(nothing)) == []


def test_licenses_wrapped_and_embedded(spark):
    whole = {"GPL-3.0": licenses.TEMPLATES[9][1], "BSD-3-Clause": licenses.TEMPLATES[15][1], "MIT": licenses.TEMPLATES[3][1]}
    wrap = lambda t, mark: "\n".join(mark + x for x in textwrap.wrap(t, 70))
    story = "the quick brown fox jumps over lazy dogs while nobody looks at them " * 12
    data = [(i, f"import something\n\n{wrap(t, mark)}\n\ndef f(): return {i}\n") for i, (t, mark) in enumerate((t, m) for t in whole.values() for m in ("", "# ", " * "))]
    data += [(20, f"{story}Licensed under the MIT License. {story}"), (21, f"{story}my license story goes on {story}")]
    got = {r["doc_id"]: (r["license"], r["basis"]) for r in rows(licenses.scan_licenses(spark.createDataFrame(data, "doc_id bigint, text string"), path_col=None))}
    assert got == {i: (list(whole)[i // 3], "header") for i in range(9)} | {20: ("MIT", "header"), 21: (None, "none")}


MIT_FILE = """MIT License

Copyright (c) 2021 Some Holder

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR
IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE
AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER
LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM,
OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE
SOFTWARE.
"""
MPL_NOTICE = """This Source Code Form is subject to the terms of the Mozilla Public
License, v. 2.0. If a copy of the MPL was not distributed with this
file, You can obtain one at https://mozilla.org/MPL/2.0/.
"""


def test_licenses_of_whole_files(spark):
    disclaimer = MIT_FILE[MIT_FILE.index("THE SOFTWARE IS"):]
    bsd = {k: f"Copyright (c) 2020, Some Holder\nAll rights reserved.\n\n{t}\n\n{disclaimer}" for k, t in licenses.TEMPLATES if k.startswith("BSD") and "disclaimer" in t}
    bsd["BSD-3-Clause"] = bsd["BSD-3-Clause"].replace("copyright holder nor", "University of Somewhere nor")
    files = {"MIT": MIT_FILE, "MPL-2.0": MPL_NOTICE, **bsd}
    data = [(10 * i + j, t, f"/p{i}/{n}") for i, body in enumerate(files.values()) for j, (n, t) in enumerate((("LICENSE", body), ("a/b.txt", "plain words")))]
    got = {r["doc_id"]: (r["license"], r["basis"]) for r in rows(licenses.scan_licenses(spark.createDataFrame(data, "doc_id bigint, text string, path string")))}
    assert got == {10 * i + j: (k, ("file", "inherited")[j]) for i, k in enumerate(files) for j in (0, 1)} and len(files) == 4


def test_licenses_inherit_along_directories(spark):
    rng = random.Random(10)
    notices = {"MIT": "Released under the MIT License.", "Apache-2.0": "Licensed under the Apache License, Version 2.0.", "CC0-1.0": "Released under CC0 1.0 Universal, public domain dedication."}
    urls = [re.sub("^[a-z]+:/", "", r["url"]) for r in spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select("url").collect()]
    dirs = {"/".join(u.split("/")[:k]) for u in urls for k in range(2, len(u.split("/")))} | {f"/r{i}/a{j}/b{k}" for i in range(3) for j in range(3) for k in range(3)} | {f"/r{i}" for i in range(3)}
    grant = {d: rng.choice(list(notices)) for d in sorted(dirs) if rng.random() < 0.4}
    files = [(d + "/LICENSE", notices[k]) for d, k in grant.items()] + [(d + f"/f{i}.txt", "plain words only") for d in sorted(dirs) for i in range(2)] + [(u, "a page without words of that kind") for u in urls]
    data = [(i, t, path) for i, (path, t) in enumerate(files)]

    def nearest(path):
        at = path
        while "/" in at:
            at = at[: at.rindex("/")]
            if at in grant:
                return grant[at], "file" if path == at + "/LICENSE" else "inherited"
        return None, "none"

    got = {r["doc_id"]: (r["license"], r["basis"]) for r in rows(licenses.scan_licenses(spark.createDataFrame(data, "doc_id bigint, text string, path string")))}
    assert got == {i: nearest(path) for i, _, path in data} and len({b for _, b in got.values()}) == 3


def test_native_plans(spark, small):
    for df in (pii.extract(small), licenses.scan_licenses(small, path_col=None)):
        plan = df._jdf.queryExecution().toString()
        assert not re.search("Python|Arrow|Pandas", plan)


# ---- pipeline ----


def test_pipeline(spark):
    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    items = [shingles(r["text"]) for r in spark.read.parquet(f"{d}/benchmark.parquet").collect()]
    out, at = {}, docs
    for name, stage in corpus_pipeline.STAGES:
        at = stage(spark, at, d).cache()
        out[name] = at
    quality, lines, near, clean, packed = (out[n] for n, _ in corpus_pipeline.STAGES)
    assert all(x.columns == docs.columns for x in (quality, lines, near, clean))
    verdict = {r["doc_id"]: r["kept"] for r in quality_rules.apply_quality_rules(docs).collect()}
    assert {r["doc_id"] for r in quality.collect()} == {k for k, v in verdict.items() if v}
    assert Counter((r["doc_id"], r["text"]) for r in lines.collect()) == Counter((d_, t) for d_, _, t in brute_lines([(r["doc_id"], r["text"]) for r in quality.collect()]))
    component = brute_components([(r["doc_id"], r["text"]) for r in lines.collect()])
    assert {r["doc_id"] for r in near.collect()} == {k for k, v in component.items() if k == v}
    dirty = {r["doc_id"] for r in near.collect() if any(100 * len(i & shingles(r["text"])) >= 75 * len(i) for i in items)}
    assert {r["doc_id"] for r in clean.collect()} == {r["doc_id"] for r in near.collect()} - dirty
    assert {r["doc_id"] for r in packed.collect()} == {r["doc_id"] for r in clean.collect()}
    assert clean.where(F.char_length("text") != F.col("n_chars")).isEmpty()
    assert corpus_pipeline.run(spark, d).count() == packed.count()


def test_pipeline_on_odd_rows(spark, odd, nothing):
    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    kept = corpus_pipeline.quality(spark, odd, d)
    verdicts = quality_rules.apply_quality_rules(odd).where("kept").count()
    assert kept.count() == verdicts and kept.columns == list(corpus_pipeline.COLUMNS)
    item = spark.read.parquet(f"{d}/benchmark.parquet").first()["text"]
    more = odd.select(*corpus_pipeline.COLUMNS).unionByName(spark.createDataFrame([(None, item, "en", "a", 1)], "doc_id bigint, text string, lang string, source string, n_chars bigint"))
    assert corpus_pipeline.decontaminated(spark, more, d).count() == ROWS_IN_ODD
    copies = spark.createDataFrame([(i, "the same five words and some more of them", "en", "a", 1) for i in (None, None, 4, 4, 3)] + [(None, "", "en", "a", 0)] * 2, more.schema)
    assert sorted((r["doc_id"] or 0, r["text"][:3]) for r in corpus_pipeline.near_duplicates(spark, copies, d).collect()) == [(0, ""), (0, ""), (3, "the")]
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, nothing, d).isEmpty()
