"""Order-preserving packing of tokenized documents into sequences of bounded length.

Documents keep their order; each is its token ids plus an end id. Cuts between sequences may fall at ends of documents
(free), at ends of sentences (a small penalty; the last end in each cell of ``RESOLUTION`` tokens) or at any multiple of
``GRID`` tokens (a larger penalty), which bounds the gap between possible cuts. A dynamic programme over the possible cuts minimises the padding plus the penalties. A sequence of t
tokens is padded to ``length``, so with cost D at cut position p the best cut before position q has the least D + p in
the window [q - length, q): a queue that keeps such sums in rising order gives it in constant time a cut. Sequences whose
size is a power of two, from ``LEAST_POWER`` up, need no padding; those few predecessors are looked up directly.

Each partition is packed by itself in blocks of about ``block_tokens`` tokens that end at a document's end, so memory
is bounded by the block and one document, and a lost task is packed again to the same result. The last sequence of a block is
padded like any other; with the default block that is less than 0.1 % of all tokens.
"""

from __future__ import annotations

import re
import zlib
from bisect import bisect_left
from collections import deque
from functools import lru_cache
from struct import pack as pack_ids

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SENTENCE_ENDS = (".</w>", "!</w>", "?</w>", "...</w>")
SENTENCE_PENALTY, GRID_PENALTY = 16, 64
GRID, RESOLUTION, LEAST_POWER, BLOCK_TOKENS = 1024, 64, 128, 1 << 20
MEMO = 1_000_000
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class WordMemo:
    """Token ids of texts, through a bounded memo of the ids of each word between white space.

    No token of the vocabulary crosses white space and its rules do not look across it, so a text's ids are those of its
    words in order. A word not in the memo goes through the tokenizer's own steps; a word of Latin-1 letters and
    ASCII marks (no apostrophe) behind them is its letters in lower case, which normalizing leaves as they are, mapped letter by letter, and its marks.
    Texts with one of the four separators that Python takes for white space and the tokenizer does not, or with the start of a
    special token, are encoded whole.
    """

    ODD = re.compile(r"[\x1c-\x1f]|<\|")
    PLAIN = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([!-&(-/:-@\[-`{-~]*)")

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        vocabulary = self.model.get_vocab()
        self.sentence_ends = np.array([vocabulary[t] for t in SENTENCE_ENDS if t in vocabulary], "<u4")
        self.steps = self.model.normalizer, self.model.pre_tokenizer, self.model.model
        letters = (chr(c) for c in range(0xC0, 0x100) if chr(c).isalpha())
        self.mapped = {ord(c): self.steps[1].pre_tokenize_str(c)[0][0] for c in letters}
        self.memo: dict[str, bytes] = {}

    def whole(self, text: str) -> bytes:
        return np.array(self.model.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _learn(self, words: set[str]) -> None:
        normalizer, splitter, merger = self.steps
        memo, plain, mapped, tokenize = self.memo, self.PLAIN.fullmatch, self.mapped, merger.tokenize
        if len(memo) + len(words) > MEMO:
            memo.clear()

        def piece(x: str) -> bytes:
            ids = [t.id for t in tokenize(x)]
            return pack_ids(f"<{len(ids)}I", *ids)

        for w in words:
            parts = plain(w)
            if parts:
                stem, mark = parts.groups()
                stem = stem.lower()
                ids = memo.get(stem)
                if ids is None:
                    ids = memo[stem] = piece(stem if stem.isascii() else stem.translate(mapped))
                if mark:
                    if mark not in memo:
                        memo[mark] = piece(mark)
                    ids += memo[mark]
                memo[w] = ids
            else:
                memo[w] = b"".join(piece(p) for p, _ in splitter.pre_tokenize_str(normalizer.normalize_str(w)))

    def ids(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit numbers."""
        if self.ODD.search(text):
            return self.whole(text)
        words = text.split()
        try:
            return b"".join(map(self.memo.__getitem__, words))
        except KeyError:
            self._learn({w for w in words if w not in self.memo})
        try:
            return b"".join(map(self.memo.__getitem__, words))
        except KeyError:  # the memo was emptied in between
            self._learn(set(words))
            return b"".join(map(self.memo.__getitem__, words))


@lru_cache(maxsize=1)
def word_memo(path: str) -> WordMemo:
    return WordMemo(path)


def best_cuts(positions: list[int], penalties: list[int], length: int) -> list[int]:
    """The cheapest choice of cuts among rising ``positions`` (the last is taken, 0 is implied), none more than
    ``length`` apart; the gap between neighbours must not exceed ``length``. Ties go to the earlier predecessor in the queue,
    and to a power of two over padding."""
    at = {0: 0}
    cost, back, where = [0], [0], [0]
    queue = deque([0])
    powers = [1 << k for k in range(length.bit_length()) if min(LEAST_POWER, length) <= 1 << k <= length]
    for q, penalty in zip(positions, penalties, strict=True):
        while where[queue[0]] < q - length:
            queue.popleft()
        best = queue[0]
        least = cost[best] + length - q + where[best]
        for p in powers:
            i = at.get(q - p)
            if i is not None and cost[i] <= least:
                least, best = cost[i], i
        here = len(where)
        at[q] = here
        where.append(q)
        back.append(best)
        cost.append(least + penalty)
        total = cost[here] + q
        while queue and cost[queue[-1]] + where[queue[-1]] > total:
            queue.pop()
        queue.append(here)
    cuts, i = [], len(where) - 1
    while i:
        cuts.append(where[i])
        i = back[i]
    return cuts[::-1]


def pack_block(ids: np.ndarray, ends: list[int], sentence_ends: np.ndarray, length: int) -> list[int]:
    """Cut positions for a block of concatenated documents whose (exclusive) ends are ``ends``."""
    if len(ids) == 0:
        return []
    document = np.array(ends, np.int64)
    marks = np.zeros(len(ids), bool)
    for end in sentence_ends.tolist():
        marks |= ids == end
    sentence = np.flatnonzero(marks) + 1
    sentence = sentence[np.append(np.diff(sentence // RESOLUTION) > 0, True)] if length >= GRID and len(sentence) else sentence
    grid = np.arange(GRID, len(ids) + 1, GRID) if length >= GRID else np.arange(1, len(ids) + 1)
    positions, first = np.unique(np.concatenate([document, sentence, grid]), return_index=True)
    penalties = np.where(first < len(document), 0, np.where(first < len(document) + len(sentence), SENTENCE_PENALTY, GRID_PENALTY))
    return best_cuts(positions.tolist(), penalties.tolist(), length)


def pack(docs: DataFrame, tokenizer: str, length: int = 4096, end_id: int = 2, block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """One row for each piece of a document in a sequence: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    ``docs`` has doc_id and text; other columns are ignored. A null or empty text is its end id alone; a null doc_id stays null;
    repeated rows are packed as often as they come. An empty table gives no rows. Sequence ids are unique and fixed by partition.
    """
    step = max(1, block_tokens)

    def run(batches):
        memo = word_memo(tokenizer)
        tail = np.array([end_id], "<u4").tobytes()
        context = TaskContext.get()
        sequence = (context.partitionId() if context else 0) << 32
        held, held_ids, held_bytes = [], [], 0

        def flush():
            nonlocal sequence
            raw = b"".join(held_ids)
            ids = np.frombuffer(raw, "<u4")
            ends = np.cumsum([len(x) // 4 for x in held_ids]).tolist()
            cuts = pack_block(ids, ends, memo.sentence_ends, length)
            rows, begin = [], 0
            for doc, end in zip(held, ends, strict=True):
                at = begin
                k = bisect_left(cuts, at + 1)
                while at < end:
                    stop = min(end, cuts[k])
                    opened = cuts[k - 1] if k else 0
                    rows.append((doc, at - begin, stop - at, zlib.crc32(raw[4 * at : 4 * stop]), end - begin, sequence + k, at - opened))
                    at, k = stop, k + 1
                begin = end
            sequence += len(cuts)
            held.clear()
            held_ids.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=[c.split()[0] for c in PIECES.split(", ")])

        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                raw = (memo.ids(text) if text else b"") + tail
                held.append(doc)
                held_ids.append(raw)
                held_bytes += len(raw)
                if held_bytes >= 4 * step:
                    yield flush()
                    held_bytes = 0
        if held:
            yield flush()

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, PIECES)


def padding(pieces: DataFrame, length: int = 4096) -> DataFrame:
    """One row: sequences, tokens, padded tokens and the padding's share; sizes that are a power of two need none."""
    sizes = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    pad = F.when(F.bit_count("n") == 1, F.lit(0)).otherwise(length - F.col("n"))
    return sizes.agg(F.count("*").alias("sequences"), F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"), F.coalesce(F.sum(pad), F.lit(0)).alias("padded")).withColumn("share", F.col("padded") / F.greatest(F.col("tokens") + F.col("padded"), F.lit(1)))
