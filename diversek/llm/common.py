"""What several operators share: Arrow slices of bounded size, byte-level words, tables of token pieces."""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

#: Word separators of the text contracts: space and the bytes 9 to 13.
SEPARATORS = b"\x20\x09\x0a\x0b\x0c\x0d"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, label: str) -> str:
    """A new folder that driver and executors share, below spark.checkpoint.dir (our own only in local mode, as in tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if not found.isDefined() and not spark.sparkContext.master.startswith(("local[", "local:")) and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = found.get() if found.isDefined() else "/tmp/checkpoints"
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex[:12]}"


def written(df: DataFrame, label: str) -> DataFrame:
    """Cuts the lineage: the rows as a Parquet table in the shared folder."""
    spark = df.sparkSession
    path = scratch(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def dropped(spark: SparkSession, *paths: str) -> None:
    """Deletes folders made by scratch() in whatever store they are."""
    for path in paths:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def give_back() -> None:
    """Freed memory goes back to the machine, where the C library can do that; else a worker keeps the most it ever held,
    for as long as it waits for its next task."""
    pa.default_memory_pool().release_unused()
    free = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if free:
        free(0)


def slices(batches: Iterator[pa.RecordBatch], column: str, budget: int) -> Iterator[pa.RecordBatch]:
    """The batches cut so that the column has at most budget bytes in each (or one row, however long)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        ends, at = np.cumsum(lengths), 0
        while at < batch.num_rows:
            before = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, before + budget, "right")))
            yield batch.slice(at, to - at)
            at = to
        del batch, lengths, ends
        give_back()


def raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column, without copying; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    held = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return held[at[0] : at[-1]], at - at[0]


_IS_SEPARATOR = np.zeros(256, bool)
_IS_SEPARATOR[list(SEPARATORS)] = True


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of every word, and the number of the first word of each text (with the total at the end)."""
    inside = ~_IS_SEPARATOR[data]
    n = len(data)
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    cut = offsets[1:-1]
    cut = cut[(cut > 0) & (cut < n)]
    first[cut] = inside[cut]
    last[cut - 1] = inside[cut - 1]
    begin, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return begin, end, np.searchsorted(begin, offsets)


_B, _POWERS = 0x9E3779B97F4A7C15 | 1, [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> list[np.ndarray]:
    if len(_POWERS[0]) <= n:
        size = 1 << (n + 1).bit_length()
        for k, base in enumerate((_B, pow(_B, -1, 1 << 64))):
            run = np.full(size, base, np.uint64)
            run[0] = 1
            _POWERS[k] = np.multiply.accumulate(run)
    return _POWERS


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every input bit over the word."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(data: np.ndarray, begin: np.ndarray, end: np.ndarray, block: int = 1 << 18) -> np.ndarray:
    """64-bit hash of each stretch of bytes (in ascending, disjoint order), by differences of one running polynomial.

    The polynomial runs over a block of bytes at a time, or over one longer stretch; hashes don't hang on the place."""
    out, at = np.empty(len(begin), np.uint64), 0
    while at < len(begin):
        low = int(begin[at])
        to = max(at + 1, int(np.searchsorted(end, low + block, "right")))
        first, last = begin[at:to] - low, end[at:to] - low
        size = int(last[-1])
        up, down = _powers(size)
        total = np.zeros(size + 1, np.uint64)
        np.cumsum((data[low : low + size].astype(np.uint64) + np.uint64(1)) * up[:size], out=total[1:])
        out[at:to] = mixed((total[last] - total[first]) * down[first] + (last - first).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
        at = to
    return out


def stretched(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[0], starts[0]+1, ... counts[0] of them, then the same from starts[1], and so on."""
    total = int(counts.sum())
    if not total:
        return np.zeros(0, np.int64)
    shift = starts - np.concatenate([[0], np.cumsum(counts)[:-1]])
    return np.repeat(shift, counts) + np.arange(total)


class PieceTable:
    """Numbers text pieces and keeps the token ids of each; forgets all at a slice's end once it holds most pieces. A task
    that ends must clear() it, or its worker holds it on while other tasks need the memory.

    encode takes a list of new pieces and gives their ids, one flat array and the count of each.
    """

    def __init__(self, encode: Callable[[list[str]], tuple[np.ndarray, np.ndarray]], most: int = 400_000):
        self.encode, self.most = encode, most
        self.clear()

    def clear(self) -> None:
        outer = self

        class Numbers(dict):
            def __missing__(self, piece):
                self[piece] = n = len(self)
                outer.fresh.append(piece)
                return n

        self.numbers, self.fresh = Numbers(), []
        self.flat, self.counts, self.starts = np.zeros(0, np.uint32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def numbered(self, texts: Iterator[list[str]]) -> list[np.ndarray]:
        """The numbers of each text's pieces; the ids of new pieces are found for all texts at once."""
        if len(self.numbers) > self.most:
            self.clear()
        at = self.numbers.__getitem__
        rows = [np.fromiter(map(at, pieces), np.int32, len(pieces)) for pieces in texts]
        for k in range(0, len(self.fresh), 20_000):
            flat, counts = self.encode(self.fresh[k : k + 20_000])
            self.flat = np.concatenate([self.flat, flat.astype(np.uint32)])
            self.counts = np.concatenate([self.counts, counts])
        if self.fresh:
            self.fresh.clear()
            self.starts = np.concatenate([[0], np.cumsum(self.counts)[:-1]]).astype(np.int64)
        return rows

    def ids(self, rows: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts, one after the other, and where each text begins and ends."""
        numbers = np.concatenate(rows) if rows else np.zeros(0, np.int32)
        counts = self.counts[numbers]
        out = self.flat[stretched(self.starts[numbers], counts)]
        of_piece = np.concatenate([[0], np.cumsum(counts)])
        of_text = np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int64)
        return out, of_piece[of_text]


def runs(sizes: list[int], most: int) -> Iterator[tuple[int, int]]:
    """Consecutive stretches of the sizes that add up to most, or hold one."""
    at, held = 0, 0
    for k, size in enumerate(sizes):
        if k > at and held + size > most:
            yield at, k
            at, held = k, 0
        held += size
    if len(sizes) > at:
        yield at, len(sizes)


def binaries(parts: list[bytes]) -> pa.Array:
    return pa.array(parts, pa.binary())


def stretches(data: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """The stretches of the bytes between consecutive bounds (from 0 on) as binary values, on the bytes as they are.

    pyarrow never lets go of a memoryview that it makes a value of, nor of all that lies under it."""
    if bounds[-1] >= 1 << 31:
        raise OverflowError("more than 2 GB of binary values in one batch")
    return pa.Array.from_buffers(pa.binary(), len(bounds) - 1, [None, pa.py_buffer(bounds.astype(np.int32)), pa.py_buffer(data)])
