"""Byte-level BPE by a hierarchical-bitmap rank queue (operator 3).

Every merge rank has a bucket of positions in a doubly linked list of symbols; a three-level bitmap over the ranks
finds the lowest rank that has any by find-first-set; positions whose pair has changed meanwhile are skipped when
their bucket is taken. Many pieces share one list, so a bucket is taken as one vector: what waits at a rank in
different pieces is merged together. Cost per piece grows with its length times the depth of the merges, not with
its square, so a piece of a megabyte is as good as a megabyte of words.

Null text is the empty text; an empty text has no ids. Columns other than the id and the text are not read.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import PieceTable, give_back, runs, slices, stretched, stretches


class RankBitmap:
    """A set of small integers with find-first-set through three levels of 64-bit words."""

    def __init__(self, size: int):
        self.levels, n = [], size
        for _ in range(3):
            n = -(-n // 64)
            self.levels.append([0] * n)
        assert n == 1, "more than 64^3 ranks"

    def add(self, x: int) -> None:
        for level in self.levels:
            level[x >> 6] |= 1 << (x & 63)
            x >>= 6

    def remove(self, x: int) -> None:
        for level in self.levels:
            level[x >> 6] &= ~(1 << (x & 63))
            if level[x >> 6]:
                return
            x >>= 6

    def first(self) -> int:
        """The least member, or -1."""
        x = 0
        for level in reversed(self.levels):
            word = level[x]
            if not word:
                return -1
            x = x << 6 | (word & -word).bit_length() - 1
        return x


class RankBpe:
    """Encoder and decoder for ranks given as bytes to rank; all 256 single bytes must be among them."""

    def __init__(self, ranks: dict[bytes, int]):
        self.size = max(ranks.values()) + 1
        self.none = ((self.size >> 6) + 1) << 6  # no merge: in no word of 64 ranks
        self.byte = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        pairs, self.early = {}, np.zeros(self.size, bool)
        self.parts: list[bytes] = [b""] * self.size
        for token, rank in ranks.items():
            self.parts[rank] = token
            for cut in range(1, len(token)):
                left, right = ranks.get(token[:cut]), ranks.get(token[cut:])
                if left is not None and right is not None:
                    pairs[left << 32 | right] = rank
                    # a symbol that can still take part in a merge of lower rank than its own
                    self.early[left] |= left > rank
                    self.early[right] |= right > rank
        self.keys = np.array(sorted(pairs), np.int64)
        self.values = np.array([pairs[k] for k in self.keys.tolist()], np.int64)
        # open addressing over the pairs: one gather finds most of them
        self.mask = (1 << (4 * len(self.keys)).bit_length()) - 1
        self.slot_key, self.slot_value = np.full(self.mask + 1, -1, np.int64), np.full(self.mask + 1, self.none, np.int64)
        left = np.arange(len(self.keys))
        place = self._place(self.keys)
        while len(left):
            free = self.slot_key[place] == -1
            took, first = np.unique(place[free], return_index=True)
            winners = np.flatnonzero(free)[first]
            self.slot_key[took], self.slot_value[took] = self.keys[left[winners]], self.values[left[winners]]
            rest = np.ones(len(left), bool)
            rest[winners] = False
            left, place = left[rest], (place[rest] + 1) & self.mask
        self.lengths = np.array([len(p) for p in self.parts], np.int64)
        self.bytes = np.frombuffer(b"".join(self.parts), np.uint8)
        self.offsets = np.concatenate([[0], np.cumsum(self.lengths)[:-1]])

    def _place(self, key: np.ndarray) -> np.ndarray:
        return ((key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(20)).astype(np.int64) & self.mask

    def rank_of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The merge rank of each pair; self.none where there is none."""
        key = left << 32 | right
        place, out = self._place(key), np.full(len(key), self.none, np.int64)
        todo = np.arange(len(key))
        while len(todo):
            held = self.slot_key[place]
            hit = held == key[todo]
            out[todo[hit]] = self.slot_value[place[hit]]
            on = ~hit & (held != -1)
            todo, place = todo[on], (place[on] + 1) & self.mask
        return out

    def encode(self, pieces: list[bytes], short: int = 64) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces in one array, and the count of each piece.

        Pieces of up to short bytes are taken from the queue by words of 64 ranks, each its lowest pair at a time;
        longer ones by single ranks, all their pairs of the rank at a time."""
        sizes = np.array([len(p) for p in pieces], np.int64)
        long = np.flatnonzero(sizes > short)
        if not len(long):
            return self._merged(pieces, sizes, 6)
        brief = np.flatnonzero(sizes <= short)
        flats, counts = zip(*(self._merged([pieces[k] for k in some.tolist()], sizes[some], by) for some, by in ((brief, 6), (long, 0))), strict=True)
        count, start = np.zeros(len(pieces), np.int64), np.zeros(len(pieces), np.int64)
        for some, own, ahead in zip((brief, long), counts, (0, len(flats[0])), strict=True):
            count[some] = own
            start[some] = ahead + np.cumsum(own) - own
        return np.concatenate(flats)[stretched(start, count)], count

    def _merged(self, pieces: list[bytes], sizes: np.ndarray, by: int) -> tuple[np.ndarray, np.ndarray]:
        n, none = int(sizes.sum()), self.none
        if not n:
            return np.zeros(0, np.uint32), np.zeros(len(pieces), np.int64)
        symbol = self.byte[np.frombuffer(b"".join(pieces), np.uint8)]
        piece = np.repeat(np.arange(len(pieces)), sizes)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        ends = np.cumsum(sizes[sizes > 0])
        after[ends - 1] = -1
        before[np.concatenate([[0], ends[:-1]])] = -1
        rank = np.full(n, none, np.int64)
        linked = np.flatnonzero(after >= 0)
        rank[linked] = self.rank_of(symbol[linked], symbol[linked + 1])
        queue, buckets = RankBitmap((self.size >> by) + 1), {}

        def put(positions: np.ndarray, keys: np.ndarray) -> None:
            order = np.argsort(keys, kind="stable")
            keys, positions = keys[order], positions[order]
            marks = np.flatnonzero(keys[1:] != keys[:-1]) + 1
            edges = [0, *marks.tolist(), len(keys)]
            for key, a, b in zip(keys[[0, *marks.tolist()]].tolist(), edges[:-1], edges[1:], strict=True):
                if key in buckets:
                    buckets[key].append(positions[a:b])
                else:
                    buckets[key] = [positions[a:b]]
                    queue.add(key)

        able = np.flatnonzero(rank < none)
        if len(able):
            put(able, rank[able] >> by)
        while (key := queue.first()) >= 0:
            taken = buckets.pop(key)
            queue.remove(key)
            at = taken[0] if len(taken) == 1 else np.concatenate(taken)
            at = at[rank[at] >> by == key]  # the others are stale
            if not len(at):
                continue
            if by:
                # by piece, rank and place: the lowest pair of each piece, the leftmost of equals, is merged now; what it
                # makes may have to be merged before the next one
                order = (piece[at] << 6 | rank[at] & 63) << 32 | at
                order.sort()
                at = order & 0xFFFFFFFF
            elif len(taken) > 1:
                at = np.unique(at)
            if by or self.early[key]:
                lead = np.ones(len(at), bool)
                lead[1:] = piece[at[1:]] != piece[at[:-1]]
                if not lead.all():
                    buckets[key] = [at[~lead]]
                    queue.add(key)
                at = at[lead]
            elif len(at) > 1 and (touching := after[at[:-1]] == at[1:]).any():
                # runs of one symbol: every second position, from the left
                start = np.concatenate([[True], ~touching])
                index = np.arange(len(at))
                at = at[(index - np.maximum.accumulate(np.where(start, index, 0))) % 2 == 0]
            gone = after[at]
            then = after[gone]
            symbol[at] = rank[at]
            rank[gone] = none
            symbol[gone] = -1
            after[at] = then
            tail = then >= 0
            before[then[tail]] = at[tail]
            prior = before[at]
            near = np.concatenate([at, prior[prior >= 0]])
            if not by and len(near) > len(at) and len(at) > 1:
                near = np.unique(near)
            rank[near] = none
            follow = after[near]
            some = follow >= 0
            near = near[some]
            fresh = self.rank_of(symbol[near], symbol[follow[some]])
            rank[near] = fresh
            some = fresh < none
            if some.any():
                put(near[some], fresh[some] >> by)
        live = symbol >= 0
        return symbol[live].astype(np.uint32), np.bincount(piece[live], minlength=len(pieces))

    def decode(self, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of the ids, and where each of the stretches given by bounds begins and ends in them."""
        ids = ids.astype(np.int64)
        sizes = self.lengths[ids]
        return self.bytes[stretched(self.offsets[ids], sizes)], np.concatenate([[0], np.cumsum(sizes)])[bounds]


@lru_cache(maxsize=2)
def encoder(path: str) -> RankBpe:
    """From a file of lines with a token in base64 and its rank."""
    with open(path, "rb") as lines:
        return RankBpe({base64.b64decode(a): int(b) for a, b in map(bytes.split, filter(bytes.strip, lines))})


@lru_cache(maxsize=2)
def _pieces(path: str, pattern: str) -> tuple[RankBpe, PieceTable, regex.Pattern]:
    bpe = encoder(path)
    return bpe, PieceTable(lambda new: bpe.encode([p.encode() for p in new]), 110_000), regex.compile(pattern)


def encode_texts(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", budget: int = 2 << 20) -> DataFrame:
    """id, n_tokens, ids (binary, little-endian unsigned 32-bit), decoded (binary): each text encoded and decoded again.

    path is the rank file, part of the installed tokenizer package on every worker; budget bounds the text bytes
    that a task holds as pieces.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, pieces, pattern_ = _pieces(path, pattern)
        try:
            yield from coded(batches, bpe, pieces, pattern_)
        finally:
            pieces.clear()
            give_back()

    def coded(batches: Iterator[pa.RecordBatch], bpe: RankBpe, pieces: PieceTable, pattern_: regex.Pattern) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, text_col, budget):
            rows = pieces.numbered(pattern_.findall(t) if t else [] for t in part.column(text_col).to_pylist())
            give_back()
            for first, last in runs([len(r) for r in rows], 50_000):
                ids, bounds = pieces.ids(rows[first:last])
                back, where = bpe.decode(ids, bounds)
                yield pa.RecordBatch.from_arrays(
                    [part.column(id_col).slice(first, last - first), pa.array(np.diff(bounds)), stretches(ids.astype("<u4"), 4 * bounds), stretches(back, where)],
                    [id_col, "n_tokens", "ids", "decoded"],
                )

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, n_tokens bigint, ids binary, decoded binary")
