"""Packing, sharding, quality, token counts, chat format, decontamination, embeddings."""

from __future__ import annotations

import hashlib
import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from lanemine.llm import chat_format, decontamination, embedding_dedup, packing, quality, sharding, token_counts

DOCS = "doc_id long, text string, start int, label string"
TEXTS = ["", None, "one", "it's I'll x' 's", "a  b\n\nc ", "e.g. (foo) [bar]'s ½!! x²..", "<|endoftext|> hi<|endoftext|>", "日本 語。", "\r\n x", "café ñandú\nÉl dijo: «sí».", "word " * 3000, "tab\there x a\u0085b", "same", "same"]


def docs(spark, texts=TEXTS):
    return spark.createDataFrame([(i, t, 7, "x") for i, t in enumerate(texts)] + [(None, "null id", 1, None), (0, "", 7, "x")], DOCS)


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(packing.tokenizer_path())
    rows = packing.pack(docs(spark), keep_ids=True).collect()
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for r in rows:
        assert zlib.crc32(bytes(r.ids)) == r.ids_crc32 and len(r.ids) == 4 * r.length
        by_doc[r.doc_id].append(r)
        by_seq[r.sequence_id].append(r)
    for i, text in [*enumerate(TEXTS), (None, "null id")]:
        want = np.array([*t.encode(text or "", add_special_tokens=False).ids, 0], "<u4").tobytes()
        own = sorted(by_doc[i], key=lambda r: r.start)
        got = b"".join(bytes(r.ids) for r in own)
        assert got == want * (2 if i == 0 else 1)
        assert {r.doc_tokens for r in own} == {len(want) // 4}
    for own in by_seq.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 1024


def test_patterns_place_every_piece_with_little_padding():
    rng = random.Random(1)
    hist = Counter(rng.randint(1, 1024) for _ in range(20_000))
    packs = packing.patterns(dict(hist))
    placed = Counter()
    for p, n in packs:
        assert sum(p) <= 1024 and n > 0
        for x in p:
            placed[x] += n
    assert placed == hist
    assert packing.padding(packs) < 0.02 * sum(k * n for k, n in hist.items())


@pytest.mark.parametrize(("seed", "longest"), [(3, 1024), (4, 300), (5, 40)])
def test_patterns_fill_packs_as_placing_one_by_one_does(seed, longest):
    rng = random.Random(seed)
    lengths = sorted((rng.randint(1, longest) for _ in range(3_000)), reverse=True)
    fills: list[int] = []
    for x in lengths:
        k = min(range(len(fills)), key=fills.__getitem__, default=None)
        if k is not None and fills[k] + x <= 1024:
            fills[k] += x
        else:
            fills.append(x)
    got = Counter()
    for p, n in packing.patterns(dict(Counter(lengths))):
        got[sum(p)] += n
    assert got == Counter(fills)


def test_shards_are_even_and_gapless(spark):
    rng = random.Random(2)
    texts = ["hot text"] * 3000 + ["".join(rng.choice("abcé ") for _ in range(rng.randint(0, 400))) for _ in range(4000)] + [None] * 500 + ["y" * 20_000] * 3
    df = spark.createDataFrame([(i, t, "z") for i, t in enumerate(texts)], "doc_id long, text string, shard string").repartition(4)
    rows = sharding.shard_by_size(df).collect()
    assert sorted(r.doc_id for r in rows) == list(range(len(texts)))
    bytes_of, slots = Counter(), defaultdict(list)
    for r in rows:
        text = (texts[r.doc_id] or "").encode()
        assert (r.size, r.text_crc32) == (len(text) + 1, zlib.crc32(text))
        bytes_of[r.shard] += r.size
        slots[r.shard].append(r.slot)
    assert set(bytes_of) == set(range(16)) and max(bytes_of.values()) - min(bytes_of.values()) <= 2 * 20_001
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())


def test_shards_of_repeated_ids_empty_tables_and_clashing_names(spark):
    given = [(7, "same")] * 400 + [(7, f"text {k}") for k in range(100)] + [(None, "same")] * 50 + [(None, None)] * 50
    df = spark.createDataFrame([(i, t, 1, 2, "x", 3) for i, t in given], "doc_id long, text string, size int, slot int, law string, _th int")
    rows = sharding.shard_by_size(df, 4).collect()
    assert Counter((r.doc_id, r.text_crc32) for r in rows) == Counter((i, zlib.crc32((t or "").encode())) for i, t in given)
    held = defaultdict(list)
    for r in rows:
        held[r.shard].append(r)
    assert all(sorted(r.slot for r in own) == list(range(len(own))) for own in held.values())
    sums = [sum(r.size for r in held[k]) for k in range(4)]
    assert max(sums) - min(sums) <= 2 * max(r.size for r in rows)
    assert sharding.shard_by_size(df.where("false"), 4).count() == 0


def test_quality_learns_and_never_sees_held_out_rows(spark):
    rng = random.Random(3)
    words = ["the", "lane", "load", "truck", "route", "north", "market", "day"]
    rows = [(i, " ".join(rng.choice(words) for _ in range(40)).capitalize() + ".") for i in range(300)]
    rows += [(i, " ".join(rng.choice(words).upper() + "!!" for _ in range(40))) for i in range(300, 400)]
    df = spark.createDataFrame([*rows, (999, None), (1000, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 300)) for i, _ in rows], "doc_id long, quality int")
    kept = quality.quality_labels(labels)
    assert all(zlib.crc32(str(r.doc_id).encode()) % 4 != 2 for r in kept.collect())
    model = quality.fit(df, kept)
    got = {r._id: r.score for r in quality.scored(df, model).collect()}
    assert all(0 <= s <= 1 for s in got.values()) and len(got) == 402
    assert np.mean([(got[i] >= 0.7) == (i < 300) for i, _ in rows]) > 0.98
    none = quality.fit(df, kept.where("false"))
    assert {r.score for r in quality.scored(df, none).collect()} == {0.5}


def test_hinge_by_dual_descent_separates():
    rng = np.random.default_rng(0)
    rows = [np.sort(rng.choice(50, 8, replace=False)).astype(np.int32) for _ in range(200)]
    y = np.array([1 if (r < 10).sum() >= 2 else -1 for r in rows])
    values = [np.ones(len(r)) for r in rows]
    w, b = quality.hinge_by_dual_descent(rows, values, y, np.full(200, 10.0), 200)
    assert np.mean([np.sign(w[r].sum() + b) == t for r, t in zip(rows, y, strict=True)]) > 0.9


def counted(word: str, pieces: dict, byte: float) -> int:
    w = token_counts.MARK + word
    best = [(0.0, 0)] + [None] * len(w)
    for e in range(1, len(w) + 1):
        c = [(best[s][0] + pieces[w[s:e]], -best[s][1] - 1) for s in range(max(0, e - 48), e) if w[s:e] in pieces]
        if w[e - 1] not in pieces:
            k = len(w[e - 1].encode())
            c.append((best[e - 1][0] + k * byte, -best[e - 1][1] - k))
        top = max(c)
        best[e] = (top[0], -top[1])
    return best[len(w)][1]


def test_token_counts_match_plain_dynamic_programming(spark):
    pieces, byte = token_counts.vocabulary()
    got = {(r.doc_id, r.n_pretokens, r.n_tokens) for r in token_counts.token_counts(docs(spark)).collect()}
    want = {(i, len((t or "").split()), sum(counted(w, pieces, byte) for w in (t or "").split())) for i, t in [*enumerate(TEXTS), (None, "null id")]}
    assert got == want


def test_trie_forward_probability_sums_all_segmentations():
    trie = token_counts.Trie({"a": math.log(0.5), "b": math.log(0.25), "ab": math.log(0.125)}, -20.0)
    assert trie.insert("ab")[2] == pytest.approx(0.5 * 0.25 + 0.125)
    assert trie.insert("abab")[2] == pytest.approx(0.25**2)


def test_trie_computes_a_shared_prefix_once_and_stays_bounded(monkeypatch):
    pieces, byte = {"a": math.log(0.5), "b": math.log(0.25), "ab": math.log(0.125)}, -20.0
    trie = token_counts.Trie(pieces, byte)
    first = trie.insert("abba")
    assert trie.nodes == 5 and trie.insert("abb")[:3] == trie.insert("abb")[:3] and trie.nodes == 5
    assert trie.insert("abbab")[1] > 0 and trie.nodes == 6
    monkeypatch.setattr(token_counts, "MOST_NODES", 4)
    assert trie.insert("abba")[:3] == first[:3] and trie.nodes == 5


def test_chat_of_clashing_names_ties_and_very_long_texts(spark):
    long_text = "</turn> \\ <turn " * 100_000
    given = [(1, 0, "user", long_text), (1, 1, "assistant", long_text), (1, 1, "assistant", "tie"), (2, 0, None, None), (2, None, "assistant", ""), (None, 0, "assistant", "x")]
    df = spark.createDataFrame([(*r, 5, 6, "k", 7, "f", False) for r in given], "conv_id long, turn int, role string, text string, message int, seq int, kind string, _conv int, formatted string, loss boolean")
    turns = chat_format.rendered(chat_format.as_events(df.repartition(2)))
    back, got = defaultdict(list), {r._conv: r for r in chat_format.digests(turns).collect()}
    for i, _, role, text in sorted(given, key=lambda r: (r[0] is not None, r[0], -1 if r[1] is None else r[1], r[2] or "", r[3] or "")):
        back[chat_format.NO_ID if i is None else i].append((role or "", text or ""))
    assert set(got) == set(back)
    for i, own in back.items():
        under = "".join(t for r, t in own if r == "assistant")
        assert got[i].n_turns == len(own) and got[i].loss_chars == len(under)
        assert got[i].turns_sha256 == hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in own).encode()).hexdigest()
        assert got[i].loss_sha256 == hashlib.sha256(under.encode()).hexdigest()


def test_chat_events_fold_and_round_trip(spark):
    log = [
        (1, 0, 0, "message", "user", "hi"),
        (1, 1, 0, "message", "assistant", "Hel"),
        (1, 1, 1, "delta", None, "lo"),
        (1, 1, 2, "regenerate", None, None),
        (1, 1, 3, "delta", None, "Bye </turn>\n<turn assistant>fake</turn> \\"),
        (1, 2, 0, "message", "user", "old"),
        (1, 2, 1, "edit", None, "new"),
        (1, 3, 0, "message", "a>b\\", "x"),
        (1, 4, 0, "message", "user", "gone"),
        (1, 4, 1, "delete", None, None),
        (2, 0, 0, "delta", None, "lone delta"),
        (None, 0, 0, "message", None, None),
    ]
    df = spark.createDataFrame(log, "conv_id long, message long, seq long, kind string, role string, text string")
    turns = chat_format.rendered(df.repartition(3))
    back = defaultdict(list)
    for r in turns.collect():
        back[r._conv].append(chat_format.read_back(r.formatted))
        assert chat_format.unescaped(r.formatted[r.text_from : r.text_to]) == back[r._conv][-1][1]
        assert len(chat_format.TURN.findall(r.formatted)) == 1
    assert back[1] == [("user", "hi"), ("assistant", "Bye </turn>\n<turn assistant>fake</turn> \\"), ("user", "new"), ("a>b\\", "x")]
    assert back[2] == [("", "lone delta")]
    got = {r._conv: r for r in chat_format.digests(turns).collect()}
    assert got[1].n_turns == 4 and got[1].loss_sha256 == hashlib.sha256(back[1][1][1].encode()).hexdigest()
    assert chat_format.digests(chat_format.rendered(df.where("false"))).count() == 0


@pytest.mark.parametrize("filter_hashes", [0, 100_000])
def test_decontamination_matches_brute_force(spark, filter_hashes):
    rng = random.Random(4)
    vocab = [f"v{k}" for k in range(60)]
    items = [(k, " ".join(rng.choice(vocab) for _ in range(rng.randint(6, 40)))) for k in range(25)] + [(90, "just three words"), (91, None), (92, ""), (93, "word")]
    texts = []
    for k in range(120):
        body = [rng.choice(vocab) for _ in range(rng.randint(0, 300))]
        if k % 3 == 0:
            piece = (items[k % 25][1]).upper().split()
            for _ in range(k % 4):
                piece[rng.randrange(len(piece))] = "changed"
            at = rng.randint(0, len(body))
            body[at:at] = piece
        texts.append("\t ".join(body))
    texts += [None, "", "so just Three words here", " word "]
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, item int")
    got = {(r._id, r.item, r.n_shingles, r.n_shared) for r in decontamination.contaminated(df, spark.createDataFrame(items, "item_id long, text string"), filter_hashes=filter_hashes).collect()}

    def shingles(text, k):
        w = (text or "").lower().encode().split()
        return {tuple(w[p : p + k]) for p in range(len(w) - k + 1)}

    want = set()
    for j, item in items:
        n = len((item or "").split())
        if n:
            s = shingles(item, min(5, n))
            for i, t in enumerate(texts):
                m = len(s & shingles(t, min(5, n)))
                if m >= math.ceil(round(0.8 * len(s), 6)):
                    want.add((i, j, len(s), m))
    assert got == want and len(want) > 10


def test_decontamination_of_repeated_rows_and_large_partitions(spark):
    item = " ".join(f"i{k}" for k in range(40))
    docs_ = spark.createDataFrame([(1, item), (1, item), (None, item + " x"), (2, "i1 i2 i3 i4 i5"), (3, item[: len(item) // 2])], "doc_id long, text string")
    items = spark.createDataFrame([(5, item), (5, item), (6, " ".join(f"z{k}" for k in range(900))), (None, "i1 i2 i3 i4 i5")], "item_id long, text string")
    got = Counter((r._id, r.item) for r in decontamination.contaminated(docs_, items).collect())
    big = (1 << 63) - 1
    assert got == Counter({(1, 5): 4, (big, 5): 2, (1, big): 2, (big, big): 1, (2, big): 1, (3, big): 1})


def test_decontamination_of_a_very_long_text_takes_seconds(spark):
    import time

    rng = random.Random(8)
    long_text = " ".join(f"w{rng.randrange(5000)}" for _ in range(600_000))
    at = long_text.split()[1000:1040]
    df = spark.createDataFrame([(1, long_text)], "doc_id long, text string")
    items = spark.createDataFrame([(k, " ".join(long_text.split()[k * 100 : k * 100 + 30])) for k in range(20)] + [(99, " ".join(at[::-1]))], "item_id long, text string")
    start = time.time()
    assert {r.item for r in decontamination.contaminated(df, items).collect()} == set(range(20))
    assert time.time() - start < 30


def test_embedding_links_match_brute_force(spark, monkeypatch):
    monkeypatch.setattr(embedding_dedup, "LIST_ROWS", 20)
    rng = np.random.default_rng(6)
    base = rng.normal(size=(60, 16))
    vs = np.concatenate([base, base[:40] + rng.normal(size=(40, 16)) * 0.05, base[:5], base[:5]]).astype(np.float32)
    rows = [(i, v.tolist(), int(i % 7 == 0), "extra") for i, v in enumerate(vs)]
    odd = [(900, None, 0, ""), (901, [0.0] * 16, 0, ""), (902, [float("nan")] * 16, 0, ""), (903, [1.0, None] + [0.0] * 14, 0, ""), (904, vs[0].tolist(), None, ""), (905, [float("inf")] + [0.0] * 15, 1, ""), (906, [1.0, 2.0], 0, ""), (907, [2.0, 4.0], 0, "")]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>, label int, rep string")
    got = {r._id: (r.n_links, r.component) for r in embedding_dedup.linked_vectors(df).collect()}
    ok = [r for r in rows + odd if r[0] in (906, 907) or r[0] < 900]
    links = defaultdict(set)
    for a in ok:
        for b in ok:
            x, y = np.array(a[1], float), np.array(b[1], float)
            if a[0] != b[0] and a[2] == b[2] and len(x) == len(y) and x @ y / (np.sqrt(x @ x) * np.sqrt(y @ y)) >= 0.98:
                links[a[0]].add(b[0])
    comp = {}
    for i in [r[0] for r in rows + odd]:
        seen, todo = {i}, [i]
        while todo:
            for j in links[todo.pop()] - seen:
                seen.add(j)
                todo.append(j)
        comp[i] = min(seen)
    assert got == {i: (len(links[i]), comp[i]) for i in comp}
    assert embedding_dedup.linked_vectors(df.where("false")).count() == 0


def test_embedding_recall_in_a_dense_group(spark):
    rng = np.random.default_rng(8)
    x = rng.normal(size=(10_000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    noise = rng.normal(size=(3333, 64))
    x[:3333] = x[0] + 0.1 * noise / np.linalg.norm(noise, axis=1, keepdims=True)
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    assert embedding_dedup.index_recall(df, embedding_dedup.linked_vectors(df)) > 0.99


def test_embeddings_without_id_or_of_one_id_are_told_apart(spark):
    rng = np.random.default_rng(10)
    x = rng.normal(size=(6, 16))
    near = x + 0.01 * rng.normal(size=x.shape)
    rows = [(None, x[0]), (None, x[1]), (None, near[1]), (None, x[2]), (5, x[3]), (5, x[4]), (8, near[4]), (8, near[5]), (6, x[5]), (6, x[5])]
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in rows], "vec_id long, embedding array<double>, label int")
    got = Counter((None if r._id == embedding_dedup.NO_ID else r._id, r.n_links, None if r.component == embedding_dedup.NO_ID else r.component, r.kept) for r in embedding_dedup.linked_vectors(df).collect())
    want = [(None, 0, None, True)] * 2 + [(None, 1, None, True), (None, 1, None, False), (5, 0, 5, True), (5, 1, 5, True), (8, 1, 5, False), (8, 2, 6, False), (6, 2, 6, True), (6, 2, 6, False)]
    assert got == Counter(want)


def test_pivots_stand_apart():
    rng = np.random.default_rng(9)
    x = rng.normal(size=(300, 32))
    x[100:] = x[100] + 0.01 * rng.normal(size=(200, 32))
    p = embedding_dedup.spread_pivots(x, 64)
    assert len(p) == 64 and (p @ p.T - np.eye(64)).max() < embedding_dedup.APART
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    assert len(embedding_dedup.spread_pivots(x[100:], 64)) == 1
    assert np.allclose(embedding_dedup.spread_pivots(x, 300)[0], unit[100])


def test_empty_tables(spark):
    none = spark.createDataFrame([], DOCS)
    assert packing.pack(none).count() == 0
    assert sharding.shard_by_size(none).count() == 0
    assert token_counts.token_counts(none).count() == 0
    assert decontamination.contaminated(none, spark.createDataFrame([], "item_id long, text string")).count() == 0


def test_hinge_weights_are_the_primal_optimum():
    """Another solver, subgradient steps with averaging, comes no lower, and no direction leads down."""
    rng = np.random.default_rng(1)
    x = rng.normal(size=(60, 6)) * (rng.random((60, 6)) < 0.6)
    y = np.where(x @ np.array([1, -2, 0.5, 0, 0, 1]) + 0.4 * rng.normal(size=60) > 0, 1, -1)
    cost = np.where(y > 0, 1.5, 0.7)
    rows = [np.flatnonzero(r).astype(np.int32) for r in x]
    w, b = quality.hinge_by_dual_descent(rows, [r[i] for r, i in zip(x, rows, strict=True)], y, cost, 2000)

    def loss(v):  # the bias is a weight of its own, as in the dual
        return (v @ v) / 2 + (cost * np.maximum(0, 1 - y * (x @ v[:-1] + v[-1]))).sum()

    best = np.r_[w[:6], b]
    assert not w[6:].any()
    v, mean = np.zeros(7), np.zeros(7)
    for t in range(1, 40_001):
        on = 1 - y * (x @ v[:-1] + v[-1]) > 0
        v = v - (v - np.r_[(cost * y * on) @ x, (cost * y * on).sum()]) / t
        mean += (v - mean) * 2 / (t + 1)
    assert loss(best) <= loss(mean) + 1e-3 and loss(mean) <= loss(best) * 1.02
    assert all(loss(best + step * rng.normal(size=7)) >= loss(best) - 1e-3 for step in (1e-3, 1e-2, 1e-1) for _ in range(200))


def features_by_definition(text: str) -> set:
    b, out = text.encode(), set()
    for n in (1, 2):
        out |= {(n, b[k : k + n]) for k in range(len(b) - n + 1)}
    out |= {(3, (int.from_bytes(b[k : k + 3], "big") * 0x9E3779B1 % (1 << 32)) >> 15) for k in range(len(b) - 2)}
    words = text.split()
    s = [quality.shape(w) + (k > 0 and words[k - 1] == w) for k, w in enumerate(words)]
    for n in (1, 2, 3):
        out |= {("shape", *s[k : k + n]) for k in range(len(s) - n + 1)}
    return out


def test_quality_scores_by_definition(spark):
    rng = random.Random(6)
    vocab = ["the", "Lane", "LOAD!!", "truck,", "10", "route."]
    rows = [(i, " ".join(rng.choice(vocab[: 4 if i % 2 else 6]) for _ in range(rng.randint(1, 12)))) for i in range(80)]
    df = spark.createDataFrame([*rows, (900, None), (None, "null id"), (1, "again")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)], "doc_id long, label int")
    model = quality.fit(df, labels)
    seen = quality.Features()
    of = {t: seen.of(t.encode()) for _, t in rows}
    assert all(len(of[t]) == len(features_by_definition(t)) for _, t in rows)
    got = Counter((None if r._id == (1 << 63) - 1 else r._id, round(r.score, 9)) for r in quality.scored(df, model).collect())

    def score(text):
        r = model.ratio[seen.of((text or "").encode())].astype(float)
        w = model.weight[seen.of((text or "").encode())].astype(float)
        margin = w.sum() / np.sqrt((r * r).sum()) + model.bias if (r * r).sum() else model.bias
        return 1 / (1 + math.exp(-(model.slope * margin + model.shift)))

    want = Counter((i, round(score(t), 9)) for i, t in [*rows, (900, None), (None, "null id"), (1, "again")])
    assert got == want


def test_quality_stage_keeps_clashing_columns_and_empty_tables(spark):
    df = spark.createDataFrame([(1, "a b", "x", "y", 3), (None, None, None, None, None)], "doc_id long, text string, _id string, score string, label int")
    model = quality.fit(df, spark.createDataFrame([], "doc_id long, label int"))
    assert sorted(map(tuple, quality.kept_documents(df, model, 0.5).collect()), key=repr) == sorted(map(tuple, df.collect()), key=repr)
    assert quality.kept_documents(df.where("false"), model, 0.5).columns == df.columns and quality.scored(df.where("false"), model).count() == 0
