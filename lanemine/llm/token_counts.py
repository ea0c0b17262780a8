"""Token counts under a unigram model by dynamic programming over a trie of pre-tokens.

A pre-token is a run without white space, marked at its start. Distinct pre-tokens are inserted in a trie; each node holds the best score of any
segmentation of its prefix into pieces, the number of pieces of that segmentation, and the forward score (the summed
probability of all segmentations). A node's values follow from its ancestors and are computed once, when it is made, for all pre-tokens that share
the prefix; the node where a pre-token ends is remembered with it. A document's count is the sum over its pre-tokens.

The pieces are those of a public vocabulary file that carries ranks, not probabilities: a piece of rank r has log-probability -log(r + 1) - log(H), the
Zipf law of its rank. A character that is no piece costs one byte piece for each of its bytes. Ties go to fewer pieces.

Each task grows a trie of its own, so nothing is shuffled; it is begun anew at ``MOST_NODES`` nodes, so memory stays bounded and only
prefixes that come back after that, or beyond ``DEEP`` characters, are computed again. Counts of terminal nodes are kept in two generations beside it.
Nulls: null and empty texts have no tokens.
"""

from __future__ import annotations

import gc
import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, public_id, table

BATCH = 2_000
WORDS = 400_000
MOST_NODES = 200_000
DEEP = 100
MARK = "▁"


def vocabulary(path: str | None = None) -> tuple[dict[str, float], float]:
    """piece -> log-probability, and the log-probability of a byte piece."""
    from lanemine import _tokenizer_assets
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path("piece_bpe_32k.model"))
    n = model.get_piece_size()
    norm = math.log(sum(1 / (r + 1) for r in range(n)))
    plain = {model.id_to_piece(i): -math.log(i + 1) - norm for i in range(n) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))}
    return plain, -math.log(n + 1) - norm


class Trie:
    """The trie of distinct pre-tokens; a node's values are computed once, when the first pre-token passes it.

    A node holds (best score, number of pieces, forward probability, pieces under way, children); each piece under way carries the values of the
    node where it began, so a child needs one step in the pieces' own trie for each of them and no look back. Forward probabilities of
    very long pre-tokens may underflow to zero; best scores and counts don't.
    """

    def __init__(self, pieces: dict[str, float], byte: float) -> None:
        self.byte = byte
        self.step: dict[int, dict[str, int]] = {0: {}}
        self.ends: dict[int, tuple[float, float]] = {}  # piece node -> (log-probability, probability)
        for piece, score in pieces.items():
            at = 0
            for char in piece:
                to = self.step[at].get(char)
                if to is None:
                    to = self.step[at][char] = len(self.step)
                    self.step[to] = {}
                at = to
            self.ends[at] = (score, math.exp(score))
        self.root, self.nodes = (0.0, 0, 1.0, (), {}), 1

    def insert(self, word: str) -> tuple:
        """The values of the node where a pre-token ends."""
        if self.nodes > MOST_NODES:
            self.root, self.nodes = (0.0, 0, 1.0, (), {}), 1
        node = self.root
        for depth, char in enumerate(word):
            child = node[4].get(char)
            if child is None:
                child = self._child(node, char)
                if depth < DEEP:  # below that, nodes of a very long pre-token are not kept
                    node[4][char] = child
                    self.nodes += 1
            node = child
        return node

    def _child(self, node: tuple, char: str) -> tuple:
        step, ends = self.step, self.ends
        at_best, at_count, at_forward, open_pieces, _ = node
        best, count, forward, under_way = -1e300, 0, 0.0, []
        for b, c, f, places in (*open_pieces, (at_best, at_count, at_forward, step[0])):
            to = places.get(char)
            if to is None:
                continue
            under_way.append((b, c, f, step[to]))
            end = ends.get(to)
            if end is not None:
                forward += f * end[1]
                key = b + end[0]
                if key > best or (key == best and c + 1 < count):
                    best, count = key, c + 1
        if step[0].get(char) not in ends:  # not a piece: its bytes
            n = len(char.encode("utf-8", "replace"))
            forward += at_forward * math.exp(n * self.byte)
            if at_best + n * self.byte > best:
                best, count = at_best + n * self.byte, at_count + n
        return best, count, forward, under_way, {}


class TerminalCounts(dict):
    """Pieces of each pre-token, from the trie's terminal nodes; two generations of bounded size."""

    def __init__(self, trie: Trie) -> None:
        super().__init__()
        self.trie, self.old = trie, {}

    def learn(self, words: set[str]) -> None:
        """Enters the unseen words of a batch."""
        if len(self) >= WORDS:
            self.old = dict(self)
            self.clear()
        old = self.old
        new = []
        for w in words.difference(self):
            n = old.get(w)
            if n is None:
                new.append(w)
            else:
                self[w] = n
        insert = self.trie.insert
        for w in sorted(new):  # so that prefixes in common are met before the trie is begun anew
            self[w] = insert(MARK + w)[1]


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """doc_id, n_pretokens, n_tokens: a row for each document."""

    def of(batches: Iterator) -> Iterator:
        counts = TerminalCounts(Trie(*vocabulary(path)))
        gc.disable()  # the trie has no cycles; the collector would walk all its nodes again and again
        try:
            for batch in batches:
                words, total = [], []
                for k in range(0, batch.num_rows, BATCH):
                    got = [text.split() for text in batch.column(1).slice(k, BATCH).to_pylist()]
                    counts.learn(set().union(*got))
                    words += map(len, got)
                    total += [sum(map(counts.__getitem__, w)) for w in got]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(words, pa.int64()), pa.array(total, pa.int64())], ["_id", "n_pretokens", "n_tokens"])
        finally:
            gc.enable()

    base = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("_text"))
    return base.mapInArrow(of, "_id long, n_pretokens long, n_tokens long").select(public_id(name="doc_id"), "n_pretokens", "n_tokens")


def op5_token_counts(spark, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))
