"""Substring dedup by a log-structured fingerprint index (operator 1).

A window is 20 consecutive words of one document. Its fingerprint is the least hash among its 5-word grams; the places
where that least gram stands are the window's anchors, about one for eight words, and equal windows have equal
fingerprints. The index keeps two logs of immutable runs, each bucketed and sorted by its hashes: gram runs (how many
anchors a fingerprint has, and where the only one is) and window runs (128-bit hashes cut to 96 bits of windows whose
fingerprint has more than one anchor).

Each batch of documents becomes a gram run, which is merge-joined with the historical runs without a shuffle. An anchor
that is alone in batch and history stands for windows that occur once. The other windows are verified by the hash of
their words: the batch's are grouped, each with its first document, and merge-joined with the historical window runs. A
historical anchor that was alone so far has no window run yet; the texts that hold such anchors are looked at again, and
their windows enter the log with the batch's. The batch's own result is complete then, and later batches never change
it. Where there are more than a few runs, they are compacted into one before the next batch.

Texts are written once, compressed, under a row key that Spark's bucket function sends to the bucket of the task that
wrote it. So the table is bucketed without a shuffle, and only anchors and hashes go to the texts, never the reverse: a
passage in a third of all documents makes no hot task, and no list of its places is ever gathered.

Batches are taken in ascending order of ids (a null id comes before all others); within a batch rows may come in any
order. Rows that share an id, or have none, are documents of their own: which of them counts as the earlier is set by
their row keys, so of equal rows one is kept whole. Null text has no words; texts of fewer words than a window lose
none. Of the other columns only those named in keep are read. An empty table gives an empty result.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import dropped, give_back, mixed, raw, scratch, slices, word_hashes, words

WINDOW, GRAM = 20, 5
_FIRST = -(1 << 63)  # stands for a null id


def _sliding(x: np.ndarray, width: int, of) -> np.ndarray:
    """of (np.minimum or np.maximum) over x[i : i + width], as long as x; what would lie beyond the end is left out."""
    out, have = x.copy(), 1
    while have < width:
        step = min(have, width - have)
        if step < len(out):
            of(out[:-step], out[step:], out=out[:-step])
        have += step
    return out


class Anchored:
    """The words of some texts with their grams, the valid windows and the fingerprint of each."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, window: int, gram: int):
        begin, end, self.first = words(data, offsets)
        n, span = len(begin), window - gram + 1
        self.span = span
        hashes = word_hashes(data, begin, end)
        grams = np.zeros(n, np.uint64)
        factor = np.uint64(0x9E3779B97F4A7C15)
        for k in range(min(gram, n)):
            grams[: n - k] = grams[: n - k] * factor + hashes[k:]
        self.grams = mixed(grams) | np.uint64(1)  # zero is kept for no gram
        rest = np.repeat(self.first[1:], np.diff(self.first)) - np.arange(n)  # words from here to the text's end
        self.valid = rest >= window
        self.least = np.where(self.valid, _sliding(self.grams, span, np.minimum), np.uint64(0))
        # a gram is an anchor if it is the least of a valid window that it stands in
        back = _sliding(self.least[::-1], span, np.maximum)[::-1] if n else self.least
        self.anchors = np.flatnonzero(back == self.grams)

    def at(self, places: pa.Array) -> np.ndarray:
        """The word numbers of places, a list for each text."""
        out = [np.zeros(0, np.int64)]
        for row, own in enumerate(places):
            if own.is_valid and len(own.values):
                found = own.values.to_numpy() + self.first[row]
                out.append(found[found < self.first[row + 1]])
        return np.concatenate(out)

    def shared(self, places: pa.Array) -> np.ndarray:
        """The windows whose fingerprint has other anchors than those, each of which stands alone."""
        alone = np.zeros(len(self.grams), bool)
        alone[self.at(places)] = True
        own = np.where(alone, self.grams, np.uint64(0xFFFFFFFFFFFFFFFF))
        return np.flatnonzero(self.valid & (_sliding(own, self.span, np.minimum) != self.least))

    def around(self, places: pa.Array) -> np.ndarray:
        """The windows whose fingerprint is one of those anchors."""
        return np.flatnonzero(self.valid & np.isin(self.least, self.grams[self.at(places)]))


#: Multipliers, rotations and addend of 32-bit Murmur3, the hash of Spark's buckets, whose seed is 42.
_K1, _K2, _ADD, _F1, _F2, _SEED = 0xCC9E2D51, 0x1B873593, 0xE6546B64, 0x85EBCA6B, 0xC2B2AE35, 42
_WORD = 0xFFFFFFFF


def row_keys(bucket_hash: int, n: int) -> np.ndarray:
    """n distinct 64-bit integers that all have the bucket hash (0 to 2^31 - 1); those of different hashes differ.

    The low half counts; the high half is solved for by running the hash backwards."""
    inverse = lambda k: pow(k, -1, 1 << 32)
    turned = lambda x, by: (x << by | x >> (32 - by)) & _WORD
    x = bucket_hash
    x ^= x >> 16
    x = x * inverse(_F2) & _WORD
    x ^= x >> 13 ^ x >> 26
    x = x * inverse(_F1) & _WORD
    x ^= x >> 16
    x = ((x ^ 8) - _ADD & _WORD) * inverse(5) & _WORD
    wanted = np.uint64(turned(x, 32 - 13))
    low, word = np.arange(n, dtype=np.uint64), np.uint64(_WORD)
    around = lambda v, by: (v << np.uint64(by) | v >> np.uint64(32 - by)) & word
    state = np.uint64(_SEED) ^ around(low * np.uint64(_K1) & word, 15) * np.uint64(_K2) & word
    state = around(state, 13) * np.uint64(5) + np.uint64(_ADD) & word
    high = around((wanted ^ state) * np.uint64(inverse(_K2)) & word, 32 - 15) * np.uint64(inverse(_K1)) & word
    return (high << np.uint64(32) | low).view(np.int64)


class FingerprintIndex:
    """Logs of sorted immutable runs below a shared folder; ingest() takes a batch in and gives its result."""

    def __init__(self, spark: SparkSession, buckets: int, window: int = WINDOW, gram: int = GRAM, most_runs: int = 2, folder: str | None = None):
        self.spark, self.buckets, self.window, self.gram, self.most_runs = spark, buckets, window, gram, most_runs
        self.folder, self.gram_runs, self.window_runs, self.texts, self.tasks, self.compactions = folder or scratch(spark, "fingerprints"), [], [], [], 0, 0
        self.retired: list[str] = []

    def _write(self, rows: DataFrame, label: str, *by: str) -> str:
        name = f"fingerprint_{label}_{uuid.uuid4().hex}"
        rows.write.format("parquet").bucketBy(self.buckets, *by).sortBy(*by).option("path", f"{self.folder}/{name}").saveAsTable(name)
        return name

    def compact(self) -> None:
        """One run of each log in place of all. The old gram runs go once it is written; batches' results still read the
        old window runs, which vacuum() deletes."""
        old, self.retired = self.gram_runs, [*self.retired, *self.window_runs]
        grams, windows = ([self.spark.table(name) for name in runs] for runs in (self.gram_runs, self.window_runs))
        whole = grams[0]
        for run in grams[1:]:
            whole = whole.unionByName(run)
        whole = whole.repartition(self.buckets, "h").groupBy("h").agg(F.least(F.sum("n"), F.lit(2)).cast("int").alias("n"), F.min("r").alias("r"), F.min("at").alias("at"))
        self.gram_runs = [self._write(whole, "grams", "h")]
        whole = windows[0].select("hi", "lo")
        for run in windows[1:]:  # a window is in one run only
            whole = whole.unionByName(run.select("hi", "lo"))
        self.window_runs = [self._write(whole.repartition(self.buckets, "hi", "lo").withColumn("r", F.lit(None).cast("bigint")), "windows", "hi", "lo")]
        self._drop(old)
        self.compactions += 1

    def _drop(self, names: list[str]) -> None:
        for name in names:
            self.spark.sql(f"DROP TABLE {name}")
            dropped(self.spark, f"{self.folder}/{name}")

    def vacuum(self) -> None:
        """Deletes compacted window runs, when the results of the batches so far have been written."""
        self._drop(self.retired)
        self.retired = []

    def ingest(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), budget: int = 1 << 19) -> DataFrame:
        """Takes the batch in; its ids must not be less than those of earlier batches.

        Gives id, the columns of keep, n_words, n_removed, kept (words joined by a space), rest (the text without the
        removed words, its own white space left; null for a null text), spans (array of start and end: the removed
        stretches, in words). Of equal windows the one in the least id, and there the earliest, is kept."""
        if len(self.gram_runs) >= self.most_runs:
            self.compact()
        window, gram, first_task = self.window, self.gram, self.tasks
        carried = [f"c{k}" for k in range(len(keep))]

        def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            press, at = zstandard.ZstdCompressor(level=1), 0
            for part in slices(batches, "text", 2 << 20):
                pressed = pa.array([None if t is None else press.compress(t) for t in part.column("text").to_pylist()], pa.binary())
                keys = row_keys(first_task + TaskContext.get().partitionId(), at + part.num_rows)[at:]
                at += part.num_rows
                yield pa.RecordBatch.from_arrays([pa.array(keys), *(part.column(c) for c in ("k", *carried)), pressed], ["r", "k", *carried, "z"])

        shape = ", ".join(f"{c} {docs.schema[name].dataType.simpleString()}" for c, name in zip(carried, keep, strict=True))
        source = docs.select(F.col(id_col).cast("bigint").alias("k"), *(F.col(name).alias(c) for c, name in zip(carried, keep, strict=True)), F.col(text_col).cast("binary").alias("text"))
        name = self._write(source.mapInArrow(packed, f"r bigint, k bigint, {shape}{', ' if shape else ''}z binary"), "texts", "r")
        # the tasks' numbers are their rows' bucket hashes
        texts = self.spark.table(name)
        last = texts.agg(F.max(F.hash("r"))).first()[0]
        self.tasks = first_task if last is None else last + 1

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in slices(batches, "z", budget):
                give_back()
                found, rows = _anchored(part, window, gram)[0], part.column("r").to_numpy()
                at = found.anchors
                row = np.repeat(np.arange(part.num_rows), np.diff(found.first))[at]
                key, owner, place = found.grams[at], rows[row], at - found.first[row]
                order = np.argsort(key, kind="stable")
                key, owner, place = key[order], owner[order], place[order]
                new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(key[new].view(np.int64)), pa.array(np.diff(np.append(new, len(key))).astype(np.int32)), pa.array(owner[new]), pa.array(place[new].astype(np.int32))], ["h", "n", "r", "at"])

        # entries are combined for each slice before the shuffle; r and at are those of the only anchor where n is 1
        entries = texts.select("r", "z").mapInArrow(run, "h bigint, n int, r bigint, at int").repartition(self.buckets, "h")
        grams = self._write(entries.groupBy("h").agg(F.least(F.sum("n"), F.lit(2)).cast("int").alias("n"), F.min("r").alias("r"), F.min("at").alias("at")), "grams", "h")
        met = self.spark.table(grams).select("h", "n", "r", "at", F.lit(0).alias("n0"), F.lit(None).cast("bigint").alias("r0"), F.lit(None).cast("int").alias("at0"))
        for older in self.gram_runs:
            then = self.spark.table(older).select(F.col("h").alias("h1"), F.col("n").alias("n1"), F.col("r").alias("r1"), F.col("at").alias("at1"))
            met = met.hint("merge").join(then.hint("merge"), F.col("h") == F.col("h1"), "left")
            met = met.select("h", "n", "r", "at", (F.col("n0") + F.coalesce("n1", F.lit(0))).alias("n0"), F.coalesce("r0", "r1").alias("r0"), F.coalesce("at0", "at1").alias("at0"))

        def places(which: str, row: str, at: str) -> DataFrame:
            rows = met.filter(which).select(F.col(row).alias("r"), F.col(at).alias("at"))
            return rows.repartition(self.buckets, "r").groupBy("r").agg(F.collect_list("at").alias("places"))

        alone = self.spark.table(self._write(places("n = 1 and n0 = 0", "r", "at"), "alone", "r"))
        held = texts.hint("merge").join(alone.hint("merge"), "r", "left")

        def hashed(of, old: bool):
            def candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                for part in slices(batches, "z", budget):
                    give_back()
                    rows, ids = part.column("r").to_numpy(), part.column("k").to_numpy()
                    keys, owners = [np.zeros((0, 2), np.int64)], [np.zeros(0, np.int64)]
                    for row, _, at, hashes in _verified(part, window, gram, of):
                        keys.append(hashes)
                        owners.append(np.full(len(at), row))
                    key, owner = np.concatenate(keys), np.concatenate(owners)
                    # the first document of each window in the slice: least id, then least row key
                    rank = np.empty(part.num_rows, np.int64)
                    rank[np.lexsort((rows, ids))] = np.arange(part.num_rows)
                    order = np.lexsort((rank[owner], key[:, 1], key[:, 0]))
                    key, owner = key[order], owner[order]
                    new = np.concatenate([[True], (key[1:] != key[:-1]).any(axis=1)]) if len(key) else np.zeros(0, bool)
                    own = pa.array(rows[owner[new]]) if not old else pa.nulls(int(new.sum()), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(key[new, 0]), pa.array(key[new, 1].astype(np.int32)), pa.array(ids[owner[new]]), own], ["hi", "lo", "k", "r"])

            return candidates

        window_shape, key = "hi bigint, lo int, k bigint, r bigint", F.coalesce("k", F.lit(_FIRST)).alias("k")
        found = held.select("r", key, "z", "places").mapInArrow(hashed(Anchored.shared, False), window_shape)
        if self.texts:  # windows of history whose anchor was alone until now: no batch's row is before them
            lifted = places("n0 = 1", "r0", "at0")
            for older in self.texts:
                again = self.spark.table(older).hint("merge").join(lifted.hint("merge"), "r").select("r", F.lit(_FIRST).alias("k"), "z", "places")
                found = found.unionByName(again.mapInArrow(hashed(Anchored.around, True), window_shape))
        # of a null id's row and a historical one with equal order the historical one (no row key) must come first
        order = F.when(F.col("r").isNull(), F.lit(_FIRST)).otherwise(F.greatest("k", F.lit(_FIRST + 1)))
        first = found.groupBy("hi", "lo").agg(F.min_by("r", order).alias("r"))
        for older in self.window_runs:
            then = self.spark.table(older).select(F.col("hi").alias("hi1"), F.col("lo").alias("lo1"))
            first = first.hint("merge").join(then.hint("merge"), (F.col("hi") == F.col("hi1")) & (F.col("lo") == F.col("lo1")), "left_anti")
        windows = self._write(first, "windows", "hi", "lo")
        firsts = self.spark.table(windows).filter("r is not null").groupBy("r").agg(F.collect_list("hi").alias("firsts"))
        self.gram_runs, self.window_runs, self.texts = [*self.gram_runs, grams], [*self.window_runs, windows], [*self.texts, name]

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in slices(batches, "z", budget):
                give_back()
                own_firsts = part.column("firsts")
                rows = {c: [] for c in ("n_words", "n_removed", "kept", "rest", "spans")}
                for row, parts, at, hashes in _verified(part, window, gram, Anchored.shared):
                    n, stretches, left = len(parts), [], parts
                    if len(at):
                        own = own_firsts[row].values.to_numpy() if own_firsts[row].is_valid else np.zeros(0, np.int64)
                        earliest = np.zeros(len(at), bool)
                        earliest[np.unique(hashes, axis=0, return_index=True)[1]] = True
                        gone = at[~(earliest & np.isin(hashes[:, 0], own))]
                        depth = np.zeros(n + 1, np.int64)
                        np.add.at(depth, gone, 1)
                        np.add.at(depth, gone + window, -1)
                        covered = np.cumsum(depth)[:n] > 0
                        edge = np.flatnonzero(np.diff(np.concatenate([[0], covered.astype(np.int8), [0]])))
                        stretches = edge.reshape(-1, 2).tolist()
                        left = [p for p, c in zip(parts, covered.tolist(), strict=True) if not c]
                    z = part.column("z")[row].as_py()
                    rows["n_words"].append(n)
                    rows["n_removed"].append(n - len(left))
                    rows["kept"].append(b" ".join(left))
                    rows["rest"].append(None if z is None else _without(zstandard.decompress(z), stretches))
                    rows["spans"].append([{"start": a, "end": b} for a, b in stretches])
                span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
                kinds = {"n_words": pa.int64(), "n_removed": pa.int64(), "kept": pa.binary(), "rest": pa.binary(), "spans": span}
                yield pa.RecordBatch.from_arrays([part.column("k"), *(part.column(c) for c in carried), *(pa.array(rows[c], kind) for c, kind in kinds.items())], ["k", *carried, *kinds])

        whole = held.join(firsts.hint("merge"), "r", "left").select("r", "k", *carried, "z", "places", "firsts")
        out = whole.mapInArrow(cut, f"k bigint, {shape}{', ' if shape else ''}n_words bigint, n_removed bigint, kept binary, rest binary, spans array<struct<start:bigint,end:bigint>>")
        made = [F.col(c).cast("string").alias(c) if c in ("kept", "rest") else F.col(c) for c in ("n_words", "n_removed", "kept", "rest", "spans")]
        return out.select(F.col("k").alias(id_col), *(F.col(c).alias(name) for c, name in zip(carried, keep, strict=True)), *made)


def _anchored(batch: pa.RecordBatch, window: int, gram: int) -> tuple[Anchored, list[bytes]]:
    texts = [zstandard.decompress(z) if z else b"" for z in batch.column("z").to_pylist()]
    offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    return Anchored(np.frombuffer(b"".join(texts), np.uint8), offsets, window, gram), texts


def _verified(batch: pa.RecordBatch, window: int, gram: int, of):
    """For each text: its row, its words, and the starts and hashes (64 and 32 bits) of the windows that of names."""
    found, texts = _anchored(batch, window, gram)
    starts = of(found, batch.column("places"))
    cuts = np.searchsorted(starts, found.first)
    for row, text in enumerate(texts):
        parts, at, hashes = text.split(), starts[cuts[row] : cuts[row + 1]] - found.first[row], b""
        if len(at):
            line = b" ".join(parts)
            ends = np.cumsum([len(p) + 1 for p in parts])
            first = np.concatenate([[0], ends[:-1]])
            hashes = b"".join([xxhash.xxh3_128_digest(line[a:b]) for a, b in zip(first[at].tolist(), (ends[at + window - 1] - 1).tolist(), strict=True)])
        both = np.frombuffer(hashes, np.int64).reshape(-1, 2)
        yield row, parts, at, np.stack([both[:, 0], both[:, 1] >> 32], axis=1)


def _without(text: bytes, stretches: list[list[int]]) -> bytes:
    """The text without the stretches of words; the white space behind a removed word goes with it."""
    if not stretches:
        return text
    begin, end, _ = words(np.frombuffer(text, np.uint8), np.array([0, len(text)]))
    out, at = [], 0
    for a, b in stretches:
        out.append(text[at : begin[a]])
        at = int(begin[b]) if b < len(begin) else len(text)
    return b"".join([*out, text[at:]])


def deduplicate(docs: DataFrame, batches: int = 3, buckets: int | None = None, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), window: int = WINDOW, gram: int = GRAM, most_runs: int = 2) -> DataFrame:
    """The results of all batches of ascending ids, taken in by an index of their own."""
    spark = docs.sparkSession
    index = FingerprintIndex(spark, buckets or int(spark.conf.get("spark.sql.shuffle.partitions")), window, gram, most_runs)
    key = F.col(id_col).cast("bigint")
    low, high = docs.agg(F.min(key), F.max(key)).first()
    if low is None:
        return index.ingest(docs, id_col, text_col, keep)
    edges = [low + (high + 1 - low) * k // batches for k in range(1, batches)]
    out = None
    for a, b in zip([None, *edges], [*edges, None], strict=True):
        within = (F.lit(True) if a is None else key >= a) & (F.lit(True) if b is None else key < b)
        result = index.ingest(docs.filter(within | key.isNull() if a is None else within), id_col, text_col, keep)
        out = result if out is None else out.unionByName(result)
    return out
