"""Packing of tokenised documents into sequences by multiway differencing (operator 2).

A task gathers the ids of its documents. Each full run of 4096 ids is a sequence of its own; the rests go, block by
block, through Karmarkar-Karp differencing: every rest begins as a partial partition of one filled window, the two
partial partitions with the greatest imbalance are merged so that full windows meet empty ones, and the one that is
left has near-equal windows. If a window exceeds the capacity, the number of windows rises by one and the block is
differenced again. The document at a block's end is cut so that the block fills its windows but for a few ids.

Blocks are made of a task's own rows in their order, so nothing is shuffled, memory is bounded by a block, and a
task that runs again after a lost executor makes the same sequences. Null text is the empty text (its closing id
alone). Rows that repeat are packed as often as they occur; columns other than the id and the text are not read.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import PieceTable, binaries, give_back, runs, slices, stretched

CAPACITY, CLOSING_ID = 4096, 2


def differenced(sizes: list[int], windows: int) -> list[list[int]]:
    """The items' numbers in each of the windows, by largest differencing first."""
    if windows == 1:
        return [list(range(len(sizes)))]
    left, right = [], []  # of the merged groups; a group below len(sizes) is an item, -1 is empty
    heap, count = [], len(sizes)
    for k, size in enumerate(sizes):
        # only the filled windows are kept, the largest first; the rest of the windows are empty
        heap.append((-size, k, np.array([size]), np.array([k])))
    heapq.heapify(heap)
    serial = count
    while len(heap) > 1:
        _, _, a, ga = heapq.heappop(heap)
        _, _, b, gb = heapq.heappop(heap)
        if len(a) + len(b) <= windows:
            sums, groups = np.concatenate([a, b]), np.concatenate([ga, gb])
        else:
            # a's largest meet b's smallest
            over = len(a) + len(b) - windows
            sums = np.concatenate([a, b[: len(b) - over]])
            groups = np.concatenate([ga, gb[: len(b) - over]])
            meet = np.arange(len(a) - over, len(a))
            made = np.arange(count + len(left), count + len(left) + over)
            low_sum, low_group = b[len(b) - over :], gb[len(b) - over :]
            left += ga[meet].tolist()
            right += low_group[::-1].tolist()
            sums[meet] = a[meet] + low_sum[::-1]
            groups[meet] = made
        order = np.argsort(-sums, kind="stable")
        sums, groups = sums[order], groups[order]
        if len(sums) == windows:  # only differences matter from here on; the common part is taken off
            sums = sums - sums[-1]
        spread = int(sums[0]) - (int(sums[-1]) if len(sums) == windows else 0)
        heapq.heappush(heap, (-spread, serial, sums, groups))
        serial += 1
    out = []
    for group in heap[0][3].tolist() if heap else []:
        items, stack = [], [group]
        while stack:
            g = stack.pop()
            if g < count:
                items.append(g)
            else:
                stack += [left[g - count], right[g - count]]
        out.append(items)
    return out


def near_equal(sizes: list[int], capacity: int) -> list[list[int]]:
    """Windows of at most capacity; their count starts at the least possible and rises while one is exceeded."""
    windows = max(1, -(-sum(sizes) // capacity)) if sizes else 0
    while windows:
        out = differenced(sizes, windows)
        if max(sum(sizes[k] for k in w) for w in out) <= capacity:
            return out
        windows += 1
    return []


@lru_cache(maxsize=2)
def _tokens(path: str) -> PieceTable:
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(path)

    def encode(pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        # words of plain letters are one unit each to the tokenizer, in lower case: they go many to a call
        plain: dict[str, int] = {}
        number, other = [], []
        for k, piece in enumerate(pieces):
            if _LETTERS.fullmatch(piece):
                number.append(plain.setdefault(piece.lower(), len(plain)))
            else:
                other.append(k)
                number.append(0)
        source = np.array(number, np.int64)
        words, joined = list(plain), []
        for at in range(0, len(words), 256):
            joined.append(" ".join(words[at : at + 256]))
        flats, counts = [], []
        for at, e in enumerate(model.encode_batch(joined, add_special_tokens=False)):
            flats.append(np.array(e.ids, np.uint32))
            counts.append(np.bincount(np.array(e.word_ids, np.int64), minlength=min(256, len(words) - 256 * at)))
        found = [e.ids for e in model.encode_batch_fast([pieces[k] for k in other], add_special_tokens=False)]
        flats.append(np.array([i for ids in found for i in ids], np.uint32))
        counts.append(np.array([len(ids) for ids in found], np.int64))
        flat, count = np.concatenate(flats), np.concatenate(counts).astype(np.int64)
        start = np.concatenate([[0], np.cumsum(count)[:-1]]).astype(np.int64)
        source[other] = len(words) + np.arange(len(other))
        return flat[stretched(start[source], count[source])], count[source]

    return PieceTable(encode, 200_000)


#: The tokenizer drops white space and never joins across it, so a text's ids are those of its words in turn. Within a
#: word it cuts behind a run of letters that punctuation follows; what a word begins with is cut there too, which makes
#: for fewer distinct pieces.
_LETTERS = re.compile(r"[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+")
_WORD = re.compile(r"(?:(?<=[ \t\n\r])|(?<=\A))[A-Za-zÀ-ÖØ-öø-ÿ]+(?=[ \t\n\r!-/:-@\[-`{-~]|\Z)|[^ \t\n\r]+")


def pack(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", block_windows: int = 64, budget: int = 4 << 20) -> DataFrame:
    """One row for each piece of a document: id, start, length, ids (binary, little-endian unsigned 32-bit), doc_tokens,
    sequence_id, offset.

    tokenizer is the tokenizer file, part of the installed package on every worker; block_windows is the number of
    windows that are balanced together, budget bounds the text bytes that a task holds as words.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _tokens(tokenizer)
        try:
            yield from laid_out(batches, table)
        finally:
            table.clear()
            give_back()

    def laid_out(batches: Iterator[pa.RecordBatch], table: PieceTable) -> Iterator[pa.RecordBatch]:
        sequence = TaskContext.get().partitionId() << 32
        rows: list[tuple] = []  # id, start, ids, doc_tokens, sequence, offset
        waiting: list[tuple] = []  # id, start, ids, doc_tokens
        held = 0
        full = block_windows * (capacity - 1)  # leaves an id a window for what differencing cannot even out

        def close() -> None:
            nonlocal sequence, waiting, held
            for window in near_equal([len(w[2]) for w in waiting], capacity):
                at = 0
                for k in window:
                    rows.append((*waiting[k], sequence, at))
                    at += len(waiting[k][2])
                sequence += 1
            waiting, held = [], 0

        def out() -> pa.RecordBatch:
            ids = [r[2].astype("<u4").tobytes() for r in rows]
            made = pa.RecordBatch.from_arrays(
                [pa.array([r[0] for r in rows], kind), *(pa.array([r[k] for r in rows], pa.int64()) for k in (1,)), pa.array([len(r[2]) for r in rows], pa.int64()), binaries(ids), *(pa.array([r[k] for r in rows], pa.int64()) for k in (3, 4, 5))],
                [id_col, "start", "length", "ids", "doc_tokens", "sequence_id", "offset"],
            )
            rows.clear()
            return made

        kind = None
        for part in slices(batches, text_col, budget):
            kind = part.column(id_col).type
            numbers = table.numbered(_WORD.findall(t) if t else [] for t in part.column(text_col).to_pylist())
            give_back()
            for doc, ids in zip(part.column(id_col).to_pylist(), (ids[a:b] for first, last in runs([len(r) for r in numbers], 200_000) for ids, bounds in [table.ids(numbers[first:last])] for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)), strict=True):
                own = np.append(ids, np.uint32(CLOSING_ID))
                n = len(own)
                whole = n // capacity * capacity
                for at in range(0, whole, capacity):
                    rows.append((doc, at, own[at : at + capacity], n, sequence, 0))
                    sequence += 1
                at = whole
                while at < n:
                    take = min(n - at, full - held)
                    waiting.append((doc, at, own[at : at + take], n))
                    held, at = held + take, at + take
                    if held == full:
                        close()
            if rows:
                yield out()
        close()
        if rows:
            yield out()

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, start bigint, length bigint, ids binary, doc_tokens bigint, sequence_id bigint, offset bigint")
