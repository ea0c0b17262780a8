"""Suffix-array dedup by prefix-free parsing: remove bytes of every 200-byte string that occurs twice.

Triggers. A rolling 32-byte hash is taken at each byte; the leftmost smallest hash of the 169 that
lie in a 200-byte string is its trigger. Equal strings have equal triggers at equal offsets, so the choice needs no
other text. Consecutive strings with one trigger form a phrase: the bytes from the first to the last of them,
overlapping the next phrase, which makes the set of phrases prefix-free. The corpus is then a parse (where each phrase
stands) over a dictionary (the distinct phrases).

Dictionary. Equal phrases are found by their bytes. What is left of a trigger's phrases differs somewhere; their suffixes are
put in byte order (a suffix array of the dictionary), and neighbours with 200 common bytes are strings that two phrases hold.
A hash of the 200 bytes only leaves out strings that no other can equal, and cuts the order in pieces of bounded memory.

Corpus order. The parse says how often a phrase stands in the corpus, and a string repeats when its phrase stands twice or its dictionary suffix
has such a neighbour. As phrases hold strings whole, the ranks of the parse behind them order only ties beyond 200 bytes, which nothing here asks for, so
they aren't made: ``suffix_order`` is the full construction, with the parse's ranks, for a text that fits one task.

Scale. A count-min sketch over triggers drops phrases whose trigger occurs once. Within an Arrow batch
equal phrases are settled and one of them is kept as evidence. The rest are grouped by trigger; triggers with more than
``HOT_ROWS`` different phrases (the edge of a passage that many documents share) are counted string by string with
map-side sums instead (by 128 hash bits), so no group is unbounded.

Nulls: null text is empty. Texts under 200 bytes lose nothing. Rows of equal id and text count as two occurrences.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import Scratch, identified, join_hot, keyed, longs, mixed, odd_constants, public_id, sliding_min, table, text_bytes, utf8
from lanemine.llm.sketch import Repeated, cells_for, repeated_bits

LENGTH = 200
GRAM = 32
HOT_ROWS = 50_000
SORT_STRINGS = 50_000
BATCH_PHRASES = 50_000
POSITION = np.uint64((1 << 31) - 1)
_BASE = 0x5851F42D4C957F2D
_BYTE = odd_constants(256, 21)


class Powers:
    """Powers of the base and of its inverse modulo 2^64, grown on demand."""

    def __init__(self) -> None:
        self.n, self.up, self.down = 0, np.empty(0, np.uint64), np.empty(0, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > self.n:
            self.n = max(n, 2 * self.n, 1 << 16)
            self.up, self.down = (np.cumprod(np.r_[np.uint64(1), np.full(self.n - 1, b, np.uint64)]) for b in (_BASE, pow(_BASE, -1, 1 << 64)))
        return self.up[:n], self.down[:n]


_POWERS = Powers()


def prefix_sums(text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sums from which the hash of any slice follows, and the inverse powers that align it."""
    up, down = _POWERS.upto(len(text) + 1)
    sums = np.zeros(len(text) + 1, np.uint64)
    np.cumsum(_BYTE[text] * up[:-1], out=sums[1:])
    return sums, down


def phrases(text: bytes, length: int = LENGTH, gram: int = GRAM):
    """trigger hash, trigger position, first and last string start of each phrase; and the prefix sums. None for short texts."""
    n = len(text)
    if n < length:
        return None
    sums, down = prefix_sums(np.frombuffer(text, np.uint8))
    grams = mixed((sums[gram:] - sums[:-gram]) * down[: n - gram + 1])
    key = (grams & ~POSITION) | np.arange(len(grams), dtype=np.uint64)
    at = (sliding_min(key, length - gram + 1) & POSITION).astype(np.int64)
    first = np.flatnonzero(np.diff(at, prepend=-1))
    last = np.r_[first[1:], len(at)] - 1
    return grams[at[first]], at[first], first, last, sums, down


def suffix_order(text: bytes, gram: int = 6, every: int = 8) -> list[int]:
    """The suffix array of one text from the dictionary's suffixes and the ranks of the parse's suffixes.

    Here every occurrence of a trigger (a gram whose hash is divisible by ``every``) ends a phrase and starts the next, so no suffix
    of a phrase that is longer than a gram is a prefix of another's, and a tie means equal bytes up to the next phrase.
    """
    text = text + b"\0" * gram  # an end that sorts first
    sums, down = prefix_sums(np.frombuffer(text, np.uint8))
    grams = mixed((sums[gram:] - sums[:-gram]) * down[: len(text) - gram + 1])
    cuts = sorted({0, *np.flatnonzero(grams % np.uint64(every) == 0).tolist()})
    words = [text[a : b + gram] for a, b in zip(cuts, [*cuts[1:], len(text)], strict=True)]
    names = {w: i for i, w in enumerate(sorted(set(words)))}
    ranks, width = [names[w] for w in words], 1
    while width < 2 * len(words):  # prefix doubling over the parse, which is far shorter than the text
        keys = [(r, ranks[i + width] if i + width < len(ranks) else -1) for i, r in enumerate(ranks)]
        order = {k: i for i, k in enumerate(sorted(set(keys)))}
        ranks, width = [order[k] for k in keys], 2 * width
    rows = []
    for i, (a, w) in enumerate(zip(cuts, words, strict=True)):
        last = i + 1 == len(words)
        rows += [(w[k:], -1 if last else ranks[i + 1], a + k) for k in range(len(w) if last else len(w) - gram)]
    return [p for _, _, p in sorted(rows) if p < len(text) - gram]


def phrase_rows(df: DataFrame, known: Repeated, length: int) -> DataFrame:
    """g, low, body, doc, th, at, spans: phrases whose trigger is estimated to occur twice, or spans that the batch itself settles."""
    names = ["g", "low", "body", "doc", "th", "at", "spans"]
    kinds = [pa.int64(), pa.int32(), pa.binary(), pa.int64(), pa.int64(), pa.int32(), pa.binary()]

    def settle(parts: list[tuple]) -> Iterator[pa.RecordBatch]:
        g, key, at, first, last = (np.concatenate([p[k] for p in parts]) for k in range(5))
        row = np.repeat(np.arange(len(parts)), [len(p[0]) for p in parts])
        order = np.lexsort((key, g))
        g, key, at, first, last, row = g[order], key[order], at[order], first[order], last[order], row[order]
        new = np.r_[True, (g[1:] != g[:-1]) | (key[1:] != key[:-1])]
        for i in np.flatnonzero(~new).tolist():  # one key: the bytes decide
            (r, a, b), (q, c, d) = ((int(row[j]), int(first[j]), int(last[j]) + length) for j in (i, i - 1))
            new[i] = parts[r][5][a:b] != parts[q][5][c:d]
        start = np.flatnonzero(new)
        count = np.diff(np.r_[start, len(g)])
        for k in range(0, len(start), 10_000):
            own, many = start[k : k + 10_000], count[k : k + 10_000] > 1
            body = [parts[r][5][a : b + length] for r, a, b in zip(row[own].tolist(), first[own].tolist(), last[own].tolist(), strict=True)]
            owner = [pa.array(np.array([parts[r][j] for r in row[own]], np.int64), pa.int64(), mask=many) for j in (6, 7)]
            yield pa.RecordBatch.from_arrays([pa.array(g[own].view(np.int64)), pa.array((at[own] - last[own]).astype(np.int32)), pa.array(body, pa.binary()), *owner, pa.array(first[own].astype(np.int32)), pa.nulls(len(own), pa.binary())], names)
        local = np.flatnonzero(np.repeat(count > 1, count))
        if len(local):
            local = local[np.argsort(row[local], kind="stable")]
            cut = np.flatnonzero(np.diff(row[local], prepend=-1))
            pairs = np.stack([first[local], last[local] + length], axis=1).astype(np.int32)
            spans, which = [x.tobytes() for x in np.split(pairs, cut[1:])], row[local][cut].tolist()
            yield pa.RecordBatch.from_arrays([pa.nulls(len(cut), kinds[0]), pa.nulls(len(cut), kinds[1]), pa.nulls(len(cut), kinds[2]), pa.array([parts[r][6] for r in which], pa.int64()), pa.array([parts[r][7] for r in which], pa.int64()), pa.nulls(len(cut), kinds[5]), pa.array(spans, pa.binary())], names)

    def find(batches: Iterator) -> Iterator:
        parts, held = [], 0
        for batch in batches:
            for i, th, text in zip(longs(batch.column(0)).tolist(), longs(batch.column(2)).tolist(), utf8(batch.column(1)), strict=True):
                got = phrases(text, length)
                if got is None:
                    continue
                g, at, first, last, sums, down = got
                keep = np.flatnonzero(known(g))
                if not len(keep):
                    continue
                g, at, first, last = g[keep], at[keep], first[keep], last[keep]
                body = (sums[last + length] - sums[first]) * down[first]
                key = mixed(body ^ ((last - first) << 32 | (at - first)).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
                parts.append((g, key, at, first, last, text, i, th))
                held += len(g)
                if held >= BATCH_PHRASES:
                    yield from settle(parts)
                    parts, held = [], 0
        if parts:
            yield from settle(parts)

    return df.mapInArrow(find, "g long, low int, body binary, doc long, th long, at int, spans binary")


def aligned(g: np.ndarray, low: np.ndarray, body: list[bytes], length: int, gram: int = GRAM):
    """row, offset before the trigger, and key of every string in the phrases; equal keys of one trigger mean equal strings."""
    left = length - gram
    size = np.fromiter(map(len, body), np.int64, len(body))
    high = low + size - length
    flat = np.frombuffer(b"".join(body), np.uint8)
    row = np.repeat(np.arange(len(body)), size)
    col = np.arange(len(flat)) - np.repeat(np.cumsum(size) - size - (left - high), size)
    sums = np.zeros((len(body), left + length + 1), np.uint64)
    sums[row, col + 1] = _BYTE[flat] * odd_constants(left + length, 22)[col]
    np.cumsum(sums, axis=1, out=sums)
    count = high - low + 1
    rows = np.repeat(np.arange(len(body)), count)
    a = np.arange(len(rows)) - np.repeat(np.cumsum(count) - count - low, count)
    keys = mixed(sums[rows, left - a + length] - sums[rows, left - a] ^ mixed(g)[rows] ^ a.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    return rows, a, keys, high


def suffix_array(flat: np.ndarray, starts: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The order of the suffixes at ``starts`` by their first ``depth`` bytes, and whether each has them all in common with the one before it."""
    suffixes = np.ndarray(max(len(flat) - depth + 1, 0), f"S{depth}", flat, strides=(1,))[starts]
    order = np.argsort(suffixes, kind="stable")
    in_order = suffixes[order].view(np.uint8).reshape(len(order), depth)
    return order, np.r_[False, (in_order[1:] == in_order[:-1]).all(axis=1)][: len(order)]


def met_twice(g: np.ndarray, low: np.ndarray, body: list[bytes], length: int):
    """(row, offset) of each string that another row of the same trigger holds too. Rows are in order of g."""
    rows, offsets = [], []
    start = np.flatnonzero(np.r_[True, g[1:] != g[:-1]])
    ends = np.r_[start[1:], len(g)]
    lo = 0
    for k, end in enumerate(ends):  # blocks of whole triggers, some 3,000 phrases
        if end - lo < 3_000 and k + 1 < len(ends):
            continue
        row, a, key, high = aligned(g[lo:end], low[lo:end], body[lo:end], length)
        by_key = np.argsort(key, kind="stable")
        same = key[by_key][1:] == key[by_key][:-1]
        may = by_key[(np.r_[False, same] | np.r_[same, False])[: len(key)]]  # strings whose key occurs once have no equal
        flat = np.frombuffer(b"".join(body[lo:end]), np.uint8)
        size = np.fromiter(map(len, body[lo:end]), np.int64, end - lo)
        at = (np.cumsum(size) - size)[row[may]] + high[row[may]] - a[may]
        cut = np.flatnonzero(np.r_[True, key[may][1:] != key[may][:-1]][: len(may)])
        pieces = np.unique(cut[np.searchsorted(cut, np.arange(0, len(may), SORT_STRINGS), side="right") - 1]).tolist()
        hit = np.zeros(len(may), bool)
        for x, y in zip(pieces, [*pieces[1:], len(may)], strict=False):
            order, common = suffix_array(flat, at[x:y], length)
            hit[x + order[common]] = True
            hit[x + order[np.r_[common[1:], False]]] = True
        rows.append(row[may[hit]] + lo)
        offsets.append(a[may[hit]])
        lo = end
    return (np.concatenate(rows), np.concatenate(offsets)) if rows else (np.empty(0, np.int64),) * 2


def repeated_spans(rows: DataFrame, length: int, buckets: int) -> DataFrame:
    """doc, th, spans of each phrase that has a string met twice."""

    def reduce(key: tuple[pa.Scalar, ...], whole: pa.Table) -> pa.Table:
        g, low, at = whole.column("g").to_numpy().view(np.uint64), whole.column("low").to_numpy().astype(np.int64), whole.column("at").to_numpy().astype(np.int64)
        body = whole.column("body").to_pylist()
        h = np.fromiter((hash(x) & (2**63 - 1) for x in body), np.int64, len(body))
        order = np.lexsort((low, h, g))
        g, low, at, h, body = g[order], low[order], at[order], h[order], [body[i] for i in order.tolist()]
        whole_same = np.array([g[i] == g[i - 1] and h[i] == h[i - 1] and low[i] == low[i - 1] and body[i] == body[i - 1] for i in range(1, len(g))], bool)
        first = np.flatnonzero(np.r_[True, ~whole_same])
        group = np.cumsum(np.r_[True, ~whole_same]) - 1
        count = np.bincount(group)
        ug, ulow, ubody = g[first], low[first], [body[i] for i in first.tolist()]
        lone = np.r_[True, ug[1:] != ug[:-1]] & np.r_[ug[1:] != ug[:-1], True]
        busy = np.flatnonzero(~lone)
        row, a = met_twice(ug[busy], ulow[busy], [ubody[i] for i in busy.tolist()], length)
        row = busy[row]
        keep = count[row] == 1  # phrases met whole are repeated from end to end
        row, a = row[keep], a[keep]
        size = np.fromiter(map(len, ubody), np.int64, len(ubody))
        start = at[first][row] + (ulow[row] + size[row] - length) - a
        order2 = np.lexsort((start, row))
        row, start = row[order2], start[order2]
        cut = np.flatnonzero(np.r_[True, (row[1:] != row[:-1]) | (start[1:] != start[:-1] + 1)]) if len(row) else np.empty(0, np.int64)
        stop = start[np.r_[cut[1:], len(row)] - 1] + length if len(row) else start
        doc, th = whole.column("doc").combine_chunks().take(pa.array(order)), whole.column("th").combine_chunks().take(pa.array(order))
        all_of = np.flatnonzero(count[group] > 1)
        where = np.r_[first[row[cut]], all_of].astype(np.int64)
        pairs = np.r_[np.stack([start[cut], stop], axis=1), np.stack([at[all_of], at[all_of] + size[group[all_of]]], axis=1)].astype(np.int32)
        out = pa.table({"doc": doc.take(pa.array(where)), "th": th.take(pa.array(where)), "spans": pa.array([x.tobytes() for x in pairs], pa.binary())})
        return out.filter(out.column("doc").is_valid())

    return rows.withColumn("bucket", F.pmod(F.xxhash64("g"), F.lit(buckets))).groupBy("bucket").applyInArrow(reduce, "doc long, th long, spans binary")


def hot_spans(rows: DataFrame, length: int, scratch: Scratch) -> DataFrame:
    """The same for triggers with very many phrases: each string is a row, counted with map-side sums and joined back."""

    def explode(batches: Iterator) -> Iterator:
        for batch in batches:
            for k in range(0, batch.num_rows, 5_000):
                part = batch.slice(k, 5_000)
                g, low, at = part.column("g").to_numpy().view(np.uint64), part.column("low").to_numpy().astype(np.int64), part.column("at").to_numpy().astype(np.int64)
                row, a, keys, high = aligned(g, low, part.column("body").to_pylist(), length)
                name = pa.array([x.tobytes() for x in np.stack([keys, g[row]], axis=1)], pa.binary())
                yield pa.RecordBatch.from_arrays([name, part.column("doc").take(pa.array(row)), part.column("th").take(pa.array(row)), pa.array((at[row] + high[row] - a).astype(np.int32))], ["k", "doc", "th", "start"])

    each = scratch.save(rows.mapInArrow(explode, "k binary, doc long, th long, start int"))
    met = F.sum(F.when(F.col("doc").isNull(), 2).otherwise(1))  # evidence without an owner stands for two
    twice = scratch.save(each.groupBy("k").agg(met.alias("n")).where("n > 1").select("k"))
    found = join_hot(each.where("doc is not null"), twice, "k", scratch)
    return found.select("doc", "th", F.concat(_int_bytes(F.col("start")), _int_bytes(F.col("start") + length)).alias("spans"))


def _int_bytes(col):
    """Four bytes, low end first."""
    return F.unhex(F.concat(*[F.lpad(F.hex(F.shiftright(col, 8 * k).bitwiseAND(255)), 2, "0") for k in range(4)]))


def marked_bytes(base: DataFrame, length: int = LENGTH, hot_rows: int = HOT_ROWS) -> DataFrame:
    """_id, _th, spans (array<binary>, pairs of int32): the repeated stretches of documents (_id, _text, _th) that have any, overlapping and unordered."""
    spark = base.sparkSession
    long_enough = base.where(F.octet_length("_text") >= length)
    total = text_bytes(long_enough)
    cells = cells_for(total / 80)

    def keys_of(batch) -> Iterator[np.ndarray]:
        for text in utf8(batch.column(1)):
            got = phrases(text, length)
            if got is not None:
                yield got[0]

    known = Repeated(spark, repeated_bits(long_enough, keys_of, cells), cells)
    scratch = Scratch(spark, "phrases")
    rows = scratch.save(phrase_rows(long_enough, known, length))
    bodies = rows.where("body is not null")
    hot = scratch.save(bodies.groupBy("g").agg(F.count("*").alias("n")).where(F.col("n") > hot_rows).select("g"))
    n_hot = hot.count()
    few = F.broadcast if n_hot <= 100_000 else (lambda x: x)
    plain = repeated_spans(bodies.join(few(hot), "g", "left_anti") if n_hot else bodies, length, max(16, total // 24_000_000))
    spans = rows.where("spans is not null").select("doc", "th", "spans").union(plain)
    if n_hot:
        spans = spans.union(hot_spans(bodies.join(few(hot), "g", "left_semi"), length, scratch))
    return spans.groupBy(F.col("doc").alias("_id"), F.col("th").alias("_th")).agg(F.collect_list("spans").alias("spans"))


def cut_out(text: bytes, spans) -> tuple[bytes, int, int]:
    """Kept bytes, number of removed bytes, number of removed runs."""
    if not spans:
        return text, 0, 0
    pairs = np.frombuffer(b"".join(spans), np.int32).reshape(-1, 2)
    steps = np.zeros(len(text) + 1, np.int32)
    np.add.at(steps, pairs[:, 0], 1)
    np.add.at(steps, pairs[:, 1], -1)
    gone = np.cumsum(steps[:-1]) > 0
    return np.frombuffer(text, np.uint8)[~gone].tobytes(), int(gone.sum()), int((np.diff(gone.astype(np.int8), prepend=0) == 1).sum())


def dedup_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, hot_rows: int = HOT_ROWS) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (binary: a cut may fall inside a character)."""

    def cut(batches: Iterator) -> Iterator:
        for batch in batches:
            texts = utf8(batch.column("_text"))
            done = [cut_out(t, s) for t, s in zip(texts, batch.column("spans").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("_id"), pa.array([len(t) for t in texts], pa.int64()), pa.array([x[1] for x in done], pa.int64()), pa.array([x[2] for x in done], pa.int64()), pa.array([x[0] for x in done], pa.binary())], ["_id", "n_bytes", "n_removed", "n_spans", "kept"])

    base = identified(docs, id_col, text_col)
    found = base.join(marked_bytes(base, length, hot_rows), ["_id", "_th"], "left").select("_id", "_text", "spans")
    return found.mapInArrow(cut, "_id long, n_bytes long, n_removed long, n_spans long, kept binary").select(public_id(name="doc_id"), "n_bytes", "n_removed", "n_spans", "kept")


def without_repeats(docs: DataFrame) -> DataFrame:
    """All rows and columns of ``docs``; text loses what repeats (and the parts of a character that a cut leaves), n_chars follows."""
    names, kinds, extra = docs.columns, docs.schema, "spans"
    while extra in {c.lower() for c in names}:
        extra += "_"

    def cut(batches: Iterator) -> Iterator:
        for batch in batches:
            at = {c: batch.schema.get_field_index(c) for c in names}
            texts = [cut_out(t or b"", s)[0].decode("utf-8", "ignore") if s else None for t, s in zip(utf8(batch.column(at["text"])), batch.column(extra).to_pylist(), strict=True)]
            old = batch.column(at["text"]).to_pylist()
            new = [o if t is None else t for o, t in zip(old, texts, strict=True)]
            cols = {c: batch.column(i) for c, i in at.items()} | {"text": pa.array(new, pa.string())}
            if "n_chars" in cols:
                n = cols["n_chars"]
                cols["n_chars"] = pa.array([v if t is None else len(t) for v, t in zip(n.to_pylist(), texts, strict=True)], n.type)
            yield pa.RecordBatch.from_arrays([cols[c] for c in names], names)

    rows, i, th = keyed(docs)
    found = marked_bytes(identified(docs)).toDF(i, th, extra)
    return rows.join(found, [i, th], "left").select(*names, extra).mapInArrow(cut, kinds)


def op9_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    out = dedup_repeats(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


#: Strings are compared as hexadecimal text, two letters a byte, which DuckDB cuts fast.
SQL = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS t FROM documents),
s AS (SELECT doc_id, p, substr(t, CAST(2 * p + 1 AS BIGINT), 400) AS w FROM (SELECT doc_id, t, unnest(range(0, len(t) // 2 - 199)) AS p FROM d)),
m AS (SELECT w FROM s GROUP BY w HAVING count(*) > 1),
hit AS (SELECT doc_id, p FROM s SEMI JOIN m USING (w)),
runs AS (SELECT doc_id, p, CASE WHEN p <= lag(p) OVER (PARTITION BY doc_id ORDER BY p) + 200 THEN 0 ELSE 1 END AS fresh FROM hit),
numbered AS (SELECT doc_id, p, sum(fresh) OVER (PARTITION BY doc_id ORDER BY p ROWS UNBOUNDED PRECEDING) AS r FROM runs),
gone AS (SELECT doc_id, r, min(p) AS a, max(p) + 200 AS b FROM numbered GROUP BY doc_id, r),
kept AS (SELECT doc_id, lag(b, 1, 0) OVER (PARTITION BY doc_id ORDER BY a) AS x, a AS y FROM gone
  UNION ALL SELECT doc_id, max(b), NULL FROM gone GROUP BY doc_id),
joined AS (SELECT k.doc_id, string_agg(substr(d.t, CAST(2 * x + 1 AS BIGINT), CAST(2 * (coalesce(y, len(d.t) // 2) - x) AS BIGINT)), '' ORDER BY x) AS t FROM kept k JOIN d USING (doc_id) GROUP BY k.doc_id),
n AS (SELECT doc_id, sum(b - a) AS removed, count(*) AS spans FROM gone GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.t) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n.removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n.spans, 0) AS BIGINT) AS n_spans,
  sha256(unhex(coalesce(joined.t, d.t))) AS kept_sha256
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN joined USING (doc_id)
"""
