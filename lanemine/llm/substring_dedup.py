"""Substring dedup over 13-word windows: a count-min prefilter, then exact grouping of what it lets through.

Step 1 counts, in merged partition sketches, the anchor of each window: the smallest hash among its nine
five-word runs. A window's anchor occurs at least as often as the window, so the estimate never
falls short, and there are some five times fewer anchors than windows.

Step 2 recomputes the windows and keeps those whose anchor was estimated in two documents or more. Inside a batch of
documents, all but the smallest document of a window are settled at once; only one entry for each
window and batch is shuffled, so a window that a third of all documents share costs an entry a batch. Entries travel packed by hash
bucket; those of a window (96 hash bits) then meet, and those above the smallest document id are marked.

Step 3 brings marked positions back to their documents.

Nulls: null text is empty. Empty and short texts (under 13 words) lose nothing. Rows of equal id never remove each
other's words; each row is returned once.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import WordHash, identified, longs, odd_constants, public_id, sliding_min, text_bytes, utf8, words_of
from lanemine.llm.sketch import Repeated, cells_for, repeated_bits

WINDOW = 13
ANCHOR = 5
BATCH_WORDS = 800_000


def run_hashes(words: np.ndarray, width: int, seed: int) -> np.ndarray:
    """A multilinear hash of every run of ``width`` words."""
    n = len(words) - width + 1
    out = np.zeros(n, np.uint64)
    for k, c in enumerate(odd_constants(width, seed)):
        out += words[k : k + n] * c
    return out ^ (out >> np.uint64(31))


def anchors(words: np.ndarray, window: int) -> np.ndarray:
    return sliding_min(run_hashes(words, min(ANCHOR, window), 101), window - min(ANCHOR, window) + 1)


def window_rows(df: DataFrame, known: Repeated, window: int, buckets: int) -> DataFrame:
    """bucket, h1, h2, pos, doc, th, runs: packed windows of a batch, a row for each bucket.

    ``doc`` and ``th`` hold the batch's documents, ``runs`` the number of windows of each, the other arrays run on over them. Rows without
    hashes hold windows that the batch itself settles.
    """
    schema = "bucket int, h1 binary, h2 binary, pos binary, doc binary, th binary, runs binary"
    names = ["bucket", "h1", "h2", "pos", "doc", "th", "runs"]

    def packed(bucket: int, at: np.ndarray, h1, h2, pos, row, ids, ths) -> tuple:
        """``at``: indices in order of row."""
        cut = np.flatnonzero(np.diff(row[at], prepend=-1))
        which = row[at][cut]
        hashes = (h1[at].tobytes(), h2[at].tobytes()) if h1 is not None else (None, None)
        return (bucket, *hashes, pos[at].astype(np.int32).tobytes(), ids[which].tobytes(), ths[which].tobytes(), np.diff(np.r_[cut, len(at)]).astype(np.int32).tobytes())

    def settle(parts: list[tuple]) -> Iterator[pa.RecordBatch]:
        h1, h2, pos = (np.concatenate([p[k] for p in parts]) for k in range(3))
        row = np.repeat(np.arange(len(parts)), [len(p[0]) for p in parts])
        ids, ths = np.array([p[3] for p in parts], np.int64), np.array([p[4] for p in parts], np.int64)
        order = np.lexsort((pos, ids[row], h2, h1))
        h1, h2, pos, row = h1[order], h2[order], pos[order], row[order]
        first = np.ones(len(h1), bool)
        first[1:] = (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])
        least = ids[row][np.flatnonzero(first)][np.cumsum(first) - 1]
        own = ids[row] == least
        one, later = np.flatnonzero(own), np.flatnonzero(~own)
        bucket = (h1 % np.uint64(buckets)).astype(np.int64)
        one = one[np.lexsort((pos[one], row[one], bucket[one]))]
        cut = np.searchsorted(bucket[one], np.arange(buckets + 1))
        out = [packed(k, one[cut[k] : cut[k + 1]], h1, h2, pos, row, ids, ths) for k in range(buckets) if cut[k] < cut[k + 1]]
        if len(later):
            at = later[np.lexsort((pos[later], row[later]))]
            out.append(packed(int(ids[row[at[0]]] % buckets), at, None, None, pos, row, ids, ths))
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if k == 0 else pa.binary()) for k, c in enumerate(zip(*out, strict=True))], names)

    def find(batches: Iterator) -> Iterator:
        hashes = WordHash()
        parts, held = [], 0
        for batch in batches:
            for i, th, text in zip(longs(batch.column(0)).tolist(), longs(batch.column(2)).tolist(), utf8(batch.column(1)), strict=True):
                words = words_of(text)
                if len(words) < window:
                    continue
                a = hashes.of(words)
                at = np.flatnonzero(known(anchors(a, window)))
                if len(at):
                    parts.append((run_hashes(a, window, 102)[at], (run_hashes(a, window, 103)[at] >> np.uint64(32)).astype(np.uint32), at, i, th))
                    held += len(at)
                if held >= BATCH_WORDS:
                    yield from settle(parts)
                    parts, held = [], 0
        if parts:
            yield from settle(parts)

    return df.mapInArrow(find, schema)


def marked_windows(rows: DataFrame) -> DataFrame:
    """doc, th, spots (int32 window starts): windows of documents above the smallest that holds them."""

    def reduce(batch: pa.Table) -> pa.Table:
        out = []
        h1, h2, pos, doc, th = [], [], [], [], []
        for r in batch.to_pylist():
            n, d, t, p = np.frombuffer(r["runs"], np.int32), np.frombuffer(r["doc"], np.int64), np.frombuffer(r["th"], np.int64), np.frombuffer(r["pos"], np.int32)
            if r["h1"] is None:
                out += list(zip(d.tolist(), t.tolist(), (x.tobytes() for x in np.split(p, np.cumsum(n)[:-1])), strict=True))
            else:
                for held, x in ((h1, np.frombuffer(r["h1"], np.uint64)), (h2, np.frombuffer(r["h2"], np.uint32)), (pos, p), (doc, np.repeat(d, n)), (th, np.repeat(t, n))):
                    held.append(x)
        if h1:
            h1, h2, pos, doc, th = map(np.concatenate, (h1, h2, pos, doc, th))
            order = np.lexsort((doc, h2, h1))
            a, b = h1[order], h2[order]
            first = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])]
            least = doc[order][np.flatnonzero(first)][np.cumsum(first) - 1]
            at = order[doc[order] > least]
            at = at[np.lexsort((pos[at], th[at], doc[at]))]
            if len(at):
                cut = np.flatnonzero(np.r_[True, (doc[at][1:] != doc[at][:-1]) | (th[at][1:] != th[at][:-1])])
                out += list(zip(doc[at][cut].tolist(), th[at][cut].tolist(), (x.tobytes() for x in np.split(pos[at], cut[1:])), strict=True))
        cols = list(zip(*out, strict=True)) if out else [[]] * 3
        return pa.table({"doc": pa.array(cols[0], pa.int64()), "th": pa.array(cols[1], pa.int64()), "spots": pa.array(cols[2], pa.binary())})

    return rows.groupBy("bucket").applyInArrow(reduce, "doc long, th long, spots binary")


def removed_words(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """_id, _text, _th, spots (array<binary>, int32 window starts): the windows to remove."""
    spark, base = docs.sparkSession, identified(docs, id_col, text_col)
    long_enough = base.where(F.octet_length("_text") >= 2 * window - 1)
    total = text_bytes(long_enough)
    cells = cells_for(total / 30)

    def keys_of(batch) -> Iterator[np.ndarray]:
        for text in utf8(batch.column(1)):
            words = words_of(text)
            if len(words) >= window:
                yield np.unique(anchors(hashes.of(words), window))

    hashes = WordHash()
    known = Repeated(spark, repeated_bits(long_enough, keys_of, cells), cells)
    marked = marked_windows(window_rows(long_enough, known, window, max(16, total // 24_000_000)))
    spots = marked.groupBy(F.col("doc").alias("_id"), F.col("th").alias("_th")).agg(F.collect_list("spots").alias("spots"))
    return base.join(spots, ["_id", "_th"], "left")


def covered(n: int, spots: list[bytes], window: int) -> np.ndarray:
    """True for each of n words that one of the windows covers."""
    steps = np.zeros(n + 1, np.int32)
    at = np.frombuffer(b"".join(spots), np.int32)
    np.add.at(steps, at, 1)
    np.add.at(steps, at + window, -1)
    return np.cumsum(steps[:n]) > 0


def dedup_substrings(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed, kept_text: each document without the words of windows that an earlier document holds."""
    def cut(batches: Iterator) -> Iterator:
        for batch in batches:
            n, gone, kept = [], [], []
            for text, spots in zip(utf8(batch.column("_text")), batch.column("spots").to_pylist(), strict=True):
                words = words_of(text)
                out = covered(len(words), spots, window) if spots else None
                n.append(len(words))
                gone.append(0 if out is None else int(out.sum()))
                kept.append(b" ".join(words if out is None else [w for w, x in zip(words, out.tolist(), strict=True) if not x]).decode())
            yield pa.RecordBatch.from_arrays([batch.column("_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], ["_id", "n_words", "n_removed", "kept_text"])

    found = removed_words(docs, id_col, text_col, window).select("_id", "_text", "spots")
    return found.mapInArrow(cut, "_id long, n_words long, n_removed long, kept_text string").select(public_id(name="doc_id"), "n_words", "n_removed", "kept_text")


def op4_substring_dedup(spark, sf_dir: str) -> DataFrame:
    from lanemine.llm.common import table

    out = dedup_substrings(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.encode("kept_text", "UTF-8"), 256).alias("kept_sha256"))


SQL = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (SELECT doc_id, ws, unnest(range(1, len(ws) - 11)) AS p FROM w WHERE len(ws) >= 13),
g AS (SELECT doc_id, p, array_to_string(ws[p:p + 12], ' ') AS t FROM s),
m AS (SELECT t, min(doc_id) AS first_doc FROM g GROUP BY t),
hit AS (SELECT g.doc_id, g.p FROM g JOIN m USING (t) WHERE g.doc_id > m.first_doc),
gone AS (SELECT DISTINCT doc_id, p + k AS q FROM hit, (SELECT unnest(range(0, 13)) AS k)),
each_word AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS q FROM w),
kept AS (SELECT e.doc_id, string_agg(e.word, ' ' ORDER BY e.q) AS t FROM each_word e ANTI JOIN gone USING (doc_id, q) GROUP BY e.doc_id),
n AS (SELECT doc_id, count(*) AS c FROM gone GROUP BY doc_id)
SELECT w.doc_id, CAST(len(w.ws) AS BIGINT) AS n_words, CAST(coalesce(n.c, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept.t, '')) AS kept_sha256
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN kept USING (doc_id)
"""
