"""Substring, suffix and SimHash dedup against brute force, with nulls, empty and long texts, ties and clashing columns."""

from __future__ import annotations

import hashlib
import random
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from lanemine.llm import simhash_dedup, substring_dedup, suffix_dedup
from lanemine.llm.graph import components
from lanemine.llm.common import Scratch, join_hot

SCHEMA = "doc_id long, text string, _id string, spans string, _th int"


def corpus(seed: int = 0) -> list[tuple]:
    rng = random.Random(seed)
    vocab = [f"w{k}" for k in range(400)] + ["é", "ñandú", "日本", "a\u0085b", "x y"]
    passage = " ".join(rng.choice(vocab) for _ in range(60))
    texts = [" ".join(rng.choice(vocab) for _ in range(rng.randint(0, 90))) for _ in range(40)]
    texts += [texts[3], texts[3], texts[5] + " more words here", passage, "intro " + passage + " outro", passage[:250] + " cut " + passage[100:]]
    texts += ["", None, "one", "a b", "De " * 300, "\t\n a  b \x0b c\r\n" * 20, " ".join(rng.choice(vocab) for _ in range(6000)), "x" * 5000, texts[7].upper()]
    rows = [(i * 3, t, "clash", "s", 1) for i, t in enumerate(texts)]
    return rows + [rows[4], (None, passage, None, None, None), (10**12, passage, None, None, None)]


def windows_removed(rows: list[tuple]) -> Counter:
    big = (1 << 63) - 1
    docs = [(big if r[0] is None else r[0], (r[1] or "").encode().split()) for r in rows]
    least: dict = {}
    for i, w in docs:
        for p in range(len(w) - 12):
            k = tuple(w[p : p + 13])
            least[k] = min(least.get(k, i), i)
    out = Counter()
    for (i, w), r in zip(docs, rows, strict=True):
        gone = set()
        for p in range(len(w) - 12):
            if least[tuple(w[p : p + 13])] < i:
                gone.update(range(p, p + 13))
        out[r[0], len(w), len(gone), b" ".join(x for q, x in enumerate(w) if q not in gone).decode()] += 1
    return out


@pytest.mark.parametrize("batch", [60, 800_000])
def test_substring_dedup_matches_brute_force(spark, monkeypatch, batch):
    monkeypatch.setattr(substring_dedup, "BATCH_WORDS", batch)
    rows = corpus()
    got = substring_dedup.dedup_substrings(spark.createDataFrame(rows, SCHEMA).repartition(3)).collect()
    assert Counter((r.doc_id, r.n_words, r.n_removed, r.kept_text) for r in got) == windows_removed(rows)


def bytes_removed(rows: list[tuple], n: int = 200) -> Counter:
    texts = [(r[0], (r[1] or "").encode()) for r in rows]
    seen = Counter(t[p : p + n] for _, t in texts for p in range(len(t) - n + 1))
    out = Counter()
    for i, t in texts:
        gone = bytearray(len(t))
        for p in range(len(t) - n + 1):
            if seen[t[p : p + n]] > 1:
                gone[p : p + n] = b"\1" * n
        runs = sum(1 for k, g in enumerate(gone) if g and not (k and gone[k - 1]))
        out[i, len(t), sum(gone), runs, bytes(x for x, g in zip(t, gone, strict=True) if not g)] += 1
    return out


@pytest.mark.parametrize("hot_rows", [1, 100_000])
def test_suffix_dedup_matches_brute_force(spark, hot_rows):
    rows = corpus(1)
    got = suffix_dedup.dedup_repeats(spark.createDataFrame(rows, SCHEMA).repartition(3), hot_rows=hot_rows).collect()
    assert Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got) == bytes_removed(rows)


def test_without_repeats_keeps_rows_and_clashing_columns(spark):
    rows = corpus(2)
    df = spark.createDataFrame(rows, SCHEMA)
    got = suffix_dedup.without_repeats(df)
    assert got.columns == df.columns
    want = Counter((k[0], k[4].decode("utf-8", "ignore")) for k, n in bytes_removed(rows).items() for _ in range(n))
    assert Counter((r.doc_id, r.text or "") for r in got.collect()) == want


def test_suffix_array_orders_by_bytes():
    flat = np.frombuffer(bytes(random.Random(9).choices(b"ab\0", k=600)) * 2, np.uint8)
    starts = np.arange(len(flat) - 20)
    order, common = suffix_dedup.suffix_array(flat, starts, 20)
    text = flat.tobytes()
    assert [text[i : i + 20] for i in order.tolist()] == sorted(text[i : i + 20] for i in starts.tolist())
    assert all(c == (text[i : i + 20] == text[j : j + 20]) for c, i, j in zip(common[1:].tolist(), order[1:].tolist(), order[:-1].tolist(), strict=True))


def test_suffix_order_is_the_suffix_array():
    for seed in range(20):
        rng = random.Random(seed)
        t = bytes(rng.choice(b"abc") for _ in range(rng.randint(1, 200))) * rng.randint(1, 3)
        assert suffix_dedup.suffix_order(t) == sorted(range(len(t)), key=lambda i: t[i:])


def fingerprint_by_definition(text: str) -> int:
    w = text.encode().lower().split()
    if not w:
        return 0
    s = [w[k : k + 3] for k in range(len(w) - 2)] or [w]
    h = [xxhash.xxh64_intdigest(b" ".join(x), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def grouped(codes: dict) -> dict:
    up = {i: i for i in codes}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(codes)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if (codes[a] ^ codes[b]).bit_count() <= 3:
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_simhash_groups_match_brute_force(spark):
    rows = [r for r in corpus(3) if r[0] is not None]
    rows = list({r[0]: r for r in rows}.values())
    base = " ".join(f"t{k}" for k in range(3000))
    rows += [(2000 + k, base.replace(f"t{k * 50} ", "zz "), "", "", 0) for k in range(12)]
    codes = {r[0]: fingerprint_by_definition(r[1] or "") for r in rows}
    want = grouped(codes)
    got = {r._id: (r.fp & (2**64 - 1), r.component) for r in simhash_dedup.near_groups(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == {i: (codes[i], want[i]) for i in codes}
    assert len({want[r[0]] for r in rows if r[0] >= 2000}) < 12


@pytest.mark.parametrize("leaf_rows", [5, 20_000])
def test_near_links_lose_nothing(spark, leaf_rows):
    rng = random.Random(5)
    codes = {rng.getrandbits(64) for _ in range(300)}
    for c in list(codes)[:60]:
        for _ in range(3):
            for b in rng.sample(range(64), rng.randint(1, 4)):
                c ^= 1 << b
            codes.add(c)
    signed = {c: c - (1 << 64) if c >> 63 else c for c in codes}
    links = simhash_dedup.near_links(spark.createDataFrame([(s,) for s in signed.values()], "fp long"), leaf_rows=leaf_rows)
    roots = {r.node: r.root for r in components(links, Scratch(spark, "t")).collect()}
    want = grouped({s: c for c, s in signed.items()})
    assert {s: roots.get(s, s) for s in signed.values()} == want


def test_shards_meet_within_the_radius_and_trees_grow():
    rng = random.Random(6)
    codes = np.array([rng.getrandbits(64) for _ in range(4000)], np.uint64)
    near = codes.copy()
    for k in range(len(near)):
        for b in rng.sample(range(64), rng.randint(0, 3)):
            near[k] ^= np.uint64(1 << b)
    vantage = simhash_dedup.vantage_points(codes[:512], 6)
    at, shard = simhash_dedup.shards_of(codes, vantage)
    at2, shard2 = simhash_dedup.shards_of(near, vantage)
    held, held2 = defaultdict(set), defaultdict(set)
    for a, s, h in [*zip(at.tolist(), shard.tolist(), [held] * len(at)), *zip(at2.tolist(), shard2.tolist(), [held2] * len(at2))]:
        h[a].add(s)
    assert all(held[k] & held2[k] for k in range(len(codes)))
    assert len(at) < 16 * len(codes) and len(set(shard.tolist())) > 1000
    tree = simhash_dedup.VantageTree(codes)
    assert isinstance(tree.root, tuple)
    met = set()
    for q, c in tree.pairs(near, 3):
        met |= set(zip(q.tolist(), c.tolist()))
    assert met >= {(k, k) for k in range(len(codes))}
    assert all((int(near[q]) ^ int(codes[c])).bit_count() <= 3 for q, c in met)


def test_hot_joins_give_the_rows_of_a_join(spark):
    big = spark.createDataFrame([(1 if k % 3 == 0 else k, k) for k in range(3000)] + [(None, -1)], "a long, v long")
    small = spark.createDataFrame([(k, k * 2) for k in range(0, 3000, 2)] + [(1, 77)], "a long, w long")
    for how in ("inner", "left"):
        want = Counter(map(tuple, big.join(small, "a", how).collect()))
        assert Counter(map(tuple, join_hot(big, small, "a", Scratch(spark, "t"), how).collect())) == want


def test_one_of_each_group_keeps_one_row(spark):
    rows = corpus(4)
    df = spark.createDataFrame(rows, SCHEMA)
    got = simhash_dedup.one_of_each_group(df)
    assert got.columns == df.columns
    codes = {(1 << 63) - 1 if r[0] is None else r[0]: fingerprint_by_definition(r[1] or "") for r in rows}
    want = grouped(codes)
    assert sorted((1 << 63) - 1 if r.doc_id is None else r.doc_id for r in got.collect()) == sorted(set(want.values()))


def test_components_of_a_long_path(spark):
    rows = [(k, k + 1) for k in range(200)] + [(500, 501), (7, 7)]
    got = {r.node: r.root for r in components(spark.createDataFrame(rows, "a long, b long"), Scratch(spark, "t")).collect()}
    assert got == {k: 0 for k in range(201)} | {500: 500, 501: 500}


def test_empty_tables(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert substring_dedup.dedup_substrings(none).count() == 0
    assert suffix_dedup.dedup_repeats(none).count() == 0
    assert simhash_dedup.near_groups(none).count() == 0


def test_digests_of_the_queries(spark, sf):
    got = substring_dedup.op4_substring_dedup(spark, sf).orderBy("doc_id").first()
    text = spark.read.parquet(f"{sf}/documents.parquet").where(f"doc_id = {got.doc_id}").first().text
    if got.n_removed == 0:
        assert got.kept_sha256 == hashlib.sha256(b" ".join(text.encode().split())).hexdigest()
    sizes = defaultdict(int)
    for r in suffix_dedup.op9_suffix_dedup(spark, sf).collect():
        sizes[r.n_removed <= r.n_bytes and (r.n_spans > 0) == (r.n_removed > 0)] += 1
    assert set(sizes) == {True}
