"""Packing by shortest-pack-first over the histogram of lengths.

A document's ids (with a closing id 0) are cut into full pieces of 1024 and a rest. The histogram of piece lengths, at most 1024
numbers, goes to the driver. Lengths are placed longest first: each piece joins the shortest open pack if it fits there, else it
opens a new one; equal packs are handled together as a pattern and a count. Pieces are then ranked inside their length and each pattern takes
a run of ranks of each length it holds, so a piece finds its sequence and its place from its rank alone.

Ranks come from counts by (length, salt): a length that a third of all rows share is spread over the salts, and no task holds a length.

Padding: a sequence is padded to 1024 unless its length is a power of two.
Nulls: a null text is empty, one piece holding the closing id. An empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import re
import zlib
from array import array
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, Scratch, public_id, table

CAPACITY = 1024
CLOSING = 0
KNOWN = 400_000
SALT_ROWS = 50_000


PUNCTUATION = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"
TWO_SPACES = re.compile(r"\s\s")


class Ids(dict):
    """Little-endian uint32 ids of words that follow a space (``lead`` " ") or don't (""), remembered in two generations of bounded size.

    A pre-token of this byte-level vocabulary holds a space only at its start or inside a run of white space. Where white space never
    stands twice in a row, a text is therefore its words, each with the space before it, and line breaks as tokens of their own. A word
    also ends a pre-token between a letter or digit and punctuation other than an apostrophe, so endings are looked up apart.
    """

    def __init__(self, encode, letters, lead: str) -> None:
        super().__init__()
        self.encode, self.letters, self.lead, self.old = encode, letters, lead, {}

    def __missing__(self, word: str) -> bytes:
        ids = self.old.get(word)
        if ids is None:
            core = word.rstrip(PUNCTUATION)
            if word.isalpha():
                ids = self.letters(self.lead + word)
            elif core != word and core and (core[-1].isalpha() or core[-1].isdecimal()) and "<|" not in word:
                ids = self[core] + self.encode(word[len(core) :])
            else:
                ids = self.encode(self.lead + word)
        if len(word) < 64:
            if len(self) >= KNOWN:
                self.old = dict(self)
                self.clear()
            self[word] = ids
        return ids


def byte_alphabet() -> dict[int, int]:
    """The character that a byte-level vocabulary writes for each byte: visible Latin-1 characters stand for themselves, the rest follow from 256 on."""
    own = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = [b for b in range(256) if b not in own]
    return {b: b for b in own} | {b: 256 + k for k, b in enumerate(rest)}


class Encoder:
    """Ids of whole texts as bytes."""

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        tokenizer, self.endings = Tokenizer.from_file(path), {}
        self.one = lambda text: array("I", tokenizer.encode(text, add_special_tokens=False).ids).tobytes()
        model, to_chars = tokenizer.model, str.maketrans(byte_alphabet())
        # letters alone are one pre-token, so the model's merges can be asked without the splitting around them
        letters = lambda text: array("I", [t.id for t in model.tokenize(text.encode().decode("latin-1").translate(to_chars))]).tobytes()
        self.line, self.first, self.spaced = self.one("\n"), Ids(self.ending, letters, ""), Ids(self.ending, letters, " ")

    def ending(self, text: str) -> bytes:
        """Short punctuation runs are few; the rest goes to the tokenizer."""
        if len(text) > 4 or text[:1].isalnum() or text[:1] == " ":
            return self.one(text)
        got = self.endings.get(text)
        if got is None:
            got = self.endings[text] = self.one(text)
        return got

    def of(self, text: str) -> bytes:
        if TWO_SPACES.search(text) or "<|" in text:
            return self.one(text)
        out: list[bytes] = []
        for k, line in enumerate(text.split("\n")):
            if k:
                out.append(self.line)
            words = line.split(" ")
            if words[0]:
                out.append(self.first[words[0]])
            elif len(words) == 1:
                continue
            out += map(self.spaced.__getitem__, words[1:])
        return b"".join(out)


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from lanemine import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, path: str | None = None, keep_ids: bool = False) -> DataFrame:
    """_id, start, length, ids_crc32, doc_tokens (and ids): every document cut into full pieces and a rest."""

    def cut(batches: Iterator) -> Iterator:
        known = Encoder(path or tokenizer_path())
        for batch in batches:
            out: list[tuple] = []
            for i, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = known.of(text) + CLOSING.to_bytes(4, "little")
                for a in range(0, len(ids), 4 * capacity):
                    piece = ids[a : a + 4 * capacity]
                    out.append((i, a // 4, len(piece) // 4, zlib.crc32(piece), len(ids) // 4, piece))
            cols = [pa.array(c) for c in list(zip(*out, strict=True))[:5]] if out else [pa.array([], pa.int64())] * 5
            ids_col = [pa.array([x[5] for x in out], pa.binary())] if keep_ids else []
            yield pa.RecordBatch.from_arrays([c.cast(pa.int64()) for c in cols] + ids_col, ["_id", "start", "length", "ids_crc32", "doc_tokens", *(["ids"] if keep_ids else [])])

    base = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("_text"))
    return base.mapInArrow(cut, "_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * keep_ids)


def patterns(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """(lengths of a pack, number of such packs), by shortest-pack-first over the histogram."""
    open_packs: dict[int, dict[tuple[int, ...], int]] = defaultdict(dict)
    fills: list[int] = []

    def put(pack: tuple[int, ...], count: int) -> None:
        fill = sum(pack)
        if fill not in open_packs or not open_packs[fill]:
            heapq.heappush(fills, fill)
        open_packs[fill][pack] = open_packs[fill].get(pack, 0) + count

    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left:
            while fills and not open_packs[fills[0]]:
                heapq.heappop(fills)
            if fills and fills[0] + length <= capacity:
                pack, count = next(iter(open_packs[fills[0]].items()))
                taken = min(left, count)
                if taken == count:
                    del open_packs[fills[0]][pack]
                else:
                    open_packs[fills[0]][pack] = count - taken
                put((*pack, length), taken)
                left -= taken
            else:  # an opened pack stays the shortest until the length no longer fits in it
                each = capacity // length
                if left >= each:
                    put((length,) * each, left // each)
                if left % each:
                    put((length,) * (left % each), 1)
                left = 0
    return [(pack, count) for packs in open_packs.values() for pack, count in packs.items()]


def padding(packs: list[tuple[tuple[int, ...], int]], capacity: int = CAPACITY) -> int:
    """Padding ids over all sequences."""
    return sum(n * (capacity - f) for p, n in packs if (f := sum(p)) & (f - 1))


class Places:
    """Where the k-th piece of each length goes."""

    def __init__(self, packs: list[tuple[tuple[int, ...], int]]) -> None:
        runs: dict[int, list[tuple[int, int, int, int]]] = defaultdict(list)
        used: dict[int, int] = defaultdict(int)
        first = 0
        for pack, count in sorted(packs):
            at = 0
            for length in sorted(set(pack), reverse=True):
                many = pack.count(length)
                runs[length].append((used[length], first, many, at))
                used[length] += count * many
                at += many * length
            first += count
        self.runs = {length: np.array(r, np.int64) for length, r in runs.items()}

    def of(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
        for value in np.unique(length):
            at = np.flatnonzero(length == value)
            runs = self.runs[int(value)]
            run = runs[np.searchsorted(runs[:, 0], rank[at], side="right") - 1]
            k = rank[at] - run[:, 0]
            sequence[at] = run[:, 1] + k // run[:, 2]
            offset[at] = run[:, 3] + k % run[:, 2] * value
        return sequence, offset


def ranked(rows: DataFrame) -> DataFrame:
    """+rank: a number from 0 among the rows of a length, from counts of (length, salt)."""
    salts = max(8, rows.count() // SALT_ROWS)
    salted = rows.withColumn("salt", F.pmod(F.xxhash64("_id", "start", "ids_crc32"), F.lit(salts)))
    counts = salted.groupBy("length", "salt").agg(F.count("*").alias("n"))
    before = counts.select("length", "salt", (F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).alias("before"))
    inside = F.row_number().over(Window.partitionBy("length", "salt").orderBy("_id", "start"))
    return salted.withColumn("inside", inside).join(before, ["length", "salt"]).withColumn("rank", F.col("before") + F.col("inside") - 1).drop("salt", "inside", "before")


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, path: str | None = None, keep_ids: bool = False) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids): a row for each piece."""
    cut = Scratch(docs.sparkSession, "pieces").save(pieces(docs, id_col, text_col, capacity, path, keep_ids))
    places = Places(patterns({r.length: r.n for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}, capacity))

    def place(batches: Iterator) -> Iterator:
        for batch in batches:
            sequence, offset = places.of(batch.column("length").to_numpy(), batch.column("rank").to_numpy())
            at = [batch.schema.get_field_index(c) for c in names]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in at), pa.array(sequence), pa.array(offset)], [*names, "sequence_id", "offset"])

    names = ["_id", "start", "length", "ids_crc32", "doc_tokens", *(["ids"] if keep_ids else [])]
    out = ranked(cut).mapInArrow(place, "_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * keep_ids + ", sequence_id long, offset long")
    return out.select(public_id(name="doc_id"), *names[1:], "sequence_id", "offset")


def op1_packing(spark, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
