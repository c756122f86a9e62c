"""Scoring of texts by a language model in a log-frequency Bloom filter (operator 4).

The filter holds n-gram counts in logarithmic steps: an n-gram of step q is entered q times, with the number of each
step, and its count is found by probing step after step until one is absent. All words and all pairs of adjacent words
of the training texts are entered; a pair's probability is its count smoothed towards the word's.

The filter is cut into places, whose number grows with the tokens, so no n-gram is left out at any size. A place is
built in one task from the occurrences that the shuffle brings there, which are its n-grams and the texts' probes at
once; only sums go back to the texts. Words and pairs that are frequent in the training texts, which would make a place
hot, are broadcast with their counts (at most 1 / common_share of each). A pair lies in the place of its word if that is
not broadcast, else in its own.

Null text is the empty text, whose only token is its end. Rows may repeat; a null id is a training row. Columns other
than the id and the text are not read. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import give_back, mixed, raw, slices, word_hashes, words, written

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Stands for the end of a text; the hash of no word is fixed to it, and a clash has the odds of any two words.
END = np.uint64(0x5BD1E995C2B2AE3D)
_STEP, _PAIR = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def tokens(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all texts' tokens, each text's end included, and where each text begins (with the total at the end)."""
    data, offsets = raw(column)
    data = _LOWER[data]
    begin, end, first = words(data, offsets)
    out = np.full(len(begin) + len(column), END, np.uint64)
    place = np.ones(len(out), bool)
    bounds = first + np.arange(len(first))
    place[bounds[1:] - 1] = False
    out[place] = word_hashes(data, begin, end)
    return out, bounds


@dataclass
class LogFilter:
    """A blocked Bloom filter of stepped counts."""

    bits: bytes | np.ndarray
    blocks: int
    base: float
    least: int  # the least step that is held
    most: int  # the largest step
    width: int = 18  # each block has 2^width bits
    probes: int = 6

    def at(self, key: np.ndarray, step: int) -> Iterator[np.ndarray]:
        """The bits of each key for the step, one array for each probe."""
        block = ((key >> np.uint64(20)) % np.uint64(self.blocks)) << np.uint64(self.width)
        mask, per = np.uint64((1 << self.width) - 1), 64 // self.width
        for p in range(self.probes):
            if p % per == 0:
                salt = np.uint64((step * 0x9E3779B97F4A7C15 + p * 0xD6E8FEB86659FD93) & 0xFFFFFFFFFFFFFFFF)
                spread = mixed(key ^ salt)
            yield block | (spread >> np.uint64(self.width * (p % per))) & mask

    def step_of(self, count: np.ndarray) -> np.ndarray:
        return 1 + np.floor(np.log(np.maximum(count, 1)) / math.log(self.base) + 1e-9).astype(np.int64)

    def count_of(self, step: np.ndarray) -> np.ndarray:
        """What a step stands for: the middle of its range on the log scale; 1 for the first step, 0 for none."""
        return np.where(step <= 0, 0.0, np.where(step == 1, 1.0, self.base ** (step - 0.5)))

    def steps(self, key: np.ndarray) -> np.ndarray:
        """The step of each key, 0 where it isn't held, by probing upward."""
        out, todo, step = np.zeros(len(key), np.int64), np.arange(len(key)), self.least
        bits = self.bits if isinstance(self.bits, np.ndarray) else np.frombuffer(self.bits, np.uint8)
        while len(todo) and step <= self.most:
            here = np.ones(len(todo), bool)
            left = np.arange(len(todo))
            for at in self.at(key[todo], step):
                at = at[left]
                held = (bits[(at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & 1
                here[left[held == 0]] = False
                left = left[held == 1]
            todo = todo[here]
            out[todo] = step
            step += 1
        return out


def build_filter(counts: DataFrame, base: float = 1.6, most_bits: int = 1 << 28, bits_an_entry: int = 12) -> LogFilter:
    """One filter of at most most_bits from rows of key (bigint hash) and n (count); what lies below the least step that
    fits is left out. score() does not use it: its filter is cut into places instead."""
    spark = counts.sparkSession
    step = (1 + F.floor(F.log(F.greatest(F.col("n"), F.lit(1)).cast("double")) / math.log(base) + 1e-9)).cast("int")
    stepped = counts.select("key", step.alias("q"))
    by_step = dict(stepped.groupBy("q").count().collect())  # a row for each step: some dozens
    most = max(by_step, default=0)
    least, entries = 1, sum(q * n for q, n in by_step.items())
    while entries * bits_an_entry > most_bits:
        least += 1
        entries = sum((q - least + 1) * n for q, n in by_step.items() if q >= least)
    shape = LogFilter(b"", max(1, -(-max(1, entries) * bits_an_entry // (1 << 18))), base, least, most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size, held, block = 1 << shape.width, None, -1

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([np.packbits(held, bitorder="little").tobytes()], pa.binary())], ["block", "bits"])

        for batch in batches:
            key = batch.column("key").to_numpy().view(np.uint64)
            q, blocks = batch.column("q").to_numpy(), batch.column("block").to_numpy()
            marks = np.concatenate([[0], np.flatnonzero(blocks[1:] != blocks[:-1]) + 1, [len(blocks)]]) if len(blocks) else [0]
            for a, b in zip(marks[:-1], marks[1:], strict=True):
                if blocks[a] != block:
                    if held is not None:
                        yield out()
                    held, block = np.zeros(size, bool), int(blocks[a])
                for s in range(shape.least, int(q[a:b].max()) + 1):
                    for at in shape.at(key[a:b][q[a:b] >= s], s):
                        held[(at & np.uint64(size - 1)).astype(np.int64)] = True
        if held is not None:
            yield out()

    block = F.expr(f"pmod(shiftrightunsigned(key, 20), {shape.blocks})")
    placed = stepped.filter(F.col("q") >= shape.least).withColumn("block", block).repartition("block").sortWithinPartitions("block")
    bits = np.zeros(shape.blocks << (shape.width - 3), np.uint8)
    # the bits come to the driver, at most most_bits of them, whatever the input
    for row in placed.mapInArrow(run, "block bigint, bits binary").toLocalIterator():
        at = row["block"] << (shape.width - 3)
        bits[at : at + (1 << (shape.width - 3))] = np.frombuffer(row["bits"], np.uint8)
    shape.bits = bits
    return shape


def _lookup(sorted_keys: np.ndarray, values: np.ndarray, key: np.ndarray) -> np.ndarray:
    """The value of each key, 0 where it is not among the sorted ones."""
    if not len(sorted_keys):
        return np.zeros(len(key), values.dtype)
    at = np.minimum(np.searchsorted(sorted_keys, key), len(sorted_keys) - 1)
    return np.where(sorted_keys[at] == key, values[at], 0)


def _pair(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    return mixed(left * _STEP + (right ^ _PAIR))


def filled(key: np.ndarray, n: np.ndarray, base: float, bits_an_entry: int) -> LogFilter:
    """The filter of all these n-grams, in one block that is as large as they need."""
    lm = LogFilter(b"", 1, base, 1, 0)
    q = lm.step_of(n)
    lm.most = int(q.max(initial=0))
    lm.width = max(10, int(q.sum() * bits_an_entry - 1).bit_length()) if len(q) else 10
    held = np.zeros(1 << lm.width, bool)
    for s in range(1, lm.most + 1):
        for at in lm.at(key[q >= s], s):
            held[at.astype(np.int64)] = True
    lm.bits = np.packbits(held, bitorder="little")
    return lm


def _place(key: np.ndarray, places: int) -> np.ndarray:
    return ((key >> np.uint64(20)) % np.uint64(places)).astype(np.uint16 if places <= 1 << 16 else np.int64)


_PACKED = "place bigint, kind int, a binary, b binary, c binary"
#: Kinds of packed rows: pairs, masses behind a word, frequent pairs, occurrences of pairs with a frequent word and with any other.
_PAIRS, _BEHIND, _BEHIND_COMMON, _COMMON_PAIRS, _KNOWN, _RARE, _KNOWN_HELD, _RARE_HELD = range(8)


def packed(kind: int, place: np.ndarray, *columns: np.ndarray) -> pa.RecordBatch:
    """One row for each place, which holds the bytes of its values of every column (three at most)."""
    order = np.argsort(place, kind="stable")
    own, first = np.unique(place[order], return_index=True)
    ends = np.append(first, len(place))
    out = [pa.array(own.astype(np.int64)), pa.array(np.full(len(own), kind, np.int32))]
    for c in columns:
        c = np.ascontiguousarray(c[order])
        out.append(pa.Array.from_buffers(pa.binary(), len(own), [None, pa.py_buffer((ends * c.itemsize).astype(np.int32)), pa.py_buffer(c)]))
    return pa.RecordBatch.from_arrays([*out, *[pa.nulls(len(own), pa.binary())] * (3 - len(columns))], ["place", "kind", "a", "b", "c"])


def places_of(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, dict[int, list[list[bytes]]]]]:
    """Each place of packed rows, which are sorted by place, with what it holds of each kind: three lists of bytes."""
    held, last = {}, None
    for batch in batches:
        for place, kind, *columns in zip(*(batch.column(c).to_pylist() for c in ("place", "kind", "a", "b", "c")), strict=True):
            if place != last and last is not None:
                yield last, held
                held = {}
            last = place
            for all_, own in zip(held.setdefault(kind, [[], [], []]), columns, strict=True):
                all_.append(own or b"")
    if last is not None:
        yield last, held


def _of(held: dict[int, list[list[bytes]]], kind: int, *types: type) -> list[np.ndarray]:
    columns = held.pop(kind, [[], [], []])
    return [np.frombuffer(b"".join(c), t) for c, t in zip(columns, types, strict=False)]


def _summed(key: np.ndarray, *values: np.ndarray) -> list[np.ndarray]:
    """The distinct keys in order and the sums of their values."""
    order = np.argsort(key, kind="stable")
    key = key[order]
    new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    return [key[new], *(np.add.reduceat(v[order], new) if len(new) else v for v in values)]


def score(docs: DataFrame, held_out: Column, id_col: str = "doc_id", text_col: str = "text", common_share: float = 2e-6, prior: float = 2000.0, budget: int = 5 << 20, place_tokens: int = 1_000_000, base: float = 1.6, bits_an_entry: int = 12) -> DataFrame:
    """id, held_out, n_tokens, n_known, train_tokens, base_score, score of every text, from a model of those not held out.

    held_out is a condition on docs. Words and pairs of at least common_share of the training tokens are broadcast with
    exact counts. prior is the weight, in tokens, of the word model in the smoothed pair probability. place_tokens is
    how many tokens a place of the filter gets on average."""
    spark = docs.sparkSession
    key = F.xxhash64(F.col(id_col), F.col(text_col))
    source = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), F.coalesce(held_out, F.lit(False)).alias("held"), key.alias("row"))
    train = source.filter("not held").select("text")

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text", budget):
            give_back()
            key, n = np.unique(tokens(part.column("text"))[0], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(n)], ["key", "n"])

    counts = written(train.mapInArrow(counted, "key bigint, n bigint").groupBy("key").agg(F.sum("n").alias("n")), "word-counts")
    # what the stepped counts of all words add up to
    step = (1 + F.floor(F.log(F.greatest(F.col("n"), F.lit(1)).cast("double")) / math.log(base) + 1e-9)).cast("int")
    stands = F.when(step == 1, 1.0).otherwise(F.pow(F.lit(base), step - 0.5))
    total, kinds, mass = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*"), F.coalesce(F.sum(stands), F.lit(0.0))).first()
    least = max(1.0, total * common_share)
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # a held-out text has places as well: all tokens count, about a seventh more
    places = max(tasks, -(-total // place_tokens))
    # at most 1 / common_share rows
    common = counts.filter(F.col("n") >= least).toPandas()
    common_key = common["key"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(common_key)
    common_key, common_n = common_key[order], common["n"].to_numpy(np.int64)[order]
    words_ = spark.sparkContext.broadcast((common_key, common_n))
    steps_of = LogFilter(b"", 1, base, 1, 0)

    def sorted_places(rows: DataFrame) -> DataFrame:
        return rows.repartition(places, "place").sortWithinPartitions("place")

    def with_before(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Tokens, those before them (a text's end before its first) and where the texts begin."""
        hashes, bounds = tokens(column)
        before = np.concatenate([[END], hashes[:-1]]).astype(np.uint64)
        before[bounds[:-1]] = END
        return hashes, before, bounds

    def paired(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text", budget):
            give_back()
            word, before, _ = with_before(part.column("text"))
            key, first, n = np.unique(_pair(before, word), return_index=True, return_counts=True)
            before = before[first]
            known = _lookup(*words_.value, before) > 0
            yield packed(_PAIRS, _place(np.where(known, key, before), places), key, before, n.astype(np.int32))

    def paired_once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for place, held in places_of(batches):
            key, before, n = _of(held, _PAIRS, np.uint64, np.uint64, np.int32)
            order = np.argsort(key, kind="stable")
            key, before, n = key[order], before[order], n[order].astype(np.int64)
            new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            key, before, n = key[new], before[new], np.add.reduceat(n, new)
            hot = n >= least
            here = np.full(len(key), place)
            yield packed(_COMMON_PAIRS, here[hot], key[hot], n[hot])
            behind, part = _summed(before, steps_of.count_of(steps_of.step_of(n)))
            known = _lookup(*words_.value, behind) > 0
            for kind, these in ((_BEHIND_COMMON, known), (_BEHIND, ~known)):
                yield packed(kind, _place(behind[these], places), behind[these], part[these])
            give_back()

    # of the pairs' shuffle only this table is needed any more: its files are deleted when it is written
    clean = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before_ = spark.conf.get(clean, None)
    spark.conf.set(clean, "true")
    try:
        pair_rows = written(sorted_places(train.mapInArrow(paired, _PACKED)).mapInArrow(paired_once, _PACKED), "pair-counts")
    finally:
        spark.conf.unset(clean) if before_ is None else spark.conf.set(clean, before_)

    def behind_once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, held in places_of(batches):
            behind, part = _summed(*_of(held, _BEHIND_COMMON, np.uint64, np.float64))
            yield pa.RecordBatch.from_arrays([pa.array(behind.view(np.int64)), pa.array(part)], ["key", "mass"])

    # at most 1 / common_share rows each
    behind = sorted_places(pair_rows.filter(F.col("kind") == _BEHIND_COMMON)).mapInArrow(behind_once, "key bigint, mass double").toPandas()
    behind_key = behind["key"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(behind_key)
    common_mass = _lookup(behind_key[order], behind["mass"].to_numpy(np.float64)[order], common_key)
    hot = pair_rows.filter(F.col("kind") == _COMMON_PAIRS).select("a", "b").toPandas()
    hot_key, hot_n = (np.frombuffer(b"".join(hot[c]), t) for c, t in (("a", np.uint64), ("b", np.int64)))
    order = np.argsort(hot_key)
    model = spark.sparkContext.broadcast((common_mass, hot_key[order], hot_n[order]))

    def probes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common_key, common_n = words_.value
        for part in slices(batches, "text", budget):
            give_back()
            word, before, bounds = with_before(part.column("text"))
            row = np.repeat(part.column("row").to_numpy().view(np.uint64), np.diff(bounds))
            n = _lookup(common_key, common_n, word)
            rare = n == 0
            key = _pair(before, word)
            left = ~rare & (_lookup(*model.value[1:], key) == 0)
            held = np.repeat(np.asarray(part.column("held").to_numpy(zero_copy_only=False), bool), np.diff(bounds))
            for kinds_, those in (((_KNOWN, _RARE), ~held), ((_KNOWN_HELD, _RARE_HELD), held)):
                at = np.flatnonzero(left & those)
                yield packed(kinds_[0], _place(key[at], places), key[at], row[at], steps_of.step_of(n[at]).astype(np.uint8))
                at = np.flatnonzero(rare & those)
                yield packed(kinds_[1], _place(word[at], places), key[at], row[at], word[at])

    def alone(count: np.ndarray) -> np.ndarray:
        return (count + 1.0) / (mass + kinds + 1.0)

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, held in places_of(batches):
            give_back()
            behind, behind_mass = _summed(*_of(held, _BEHIND, np.uint64, np.float64))
            (key, row, q), (key2, row2, word2) = (_of(held, kind, np.uint64, np.uint64, last) for kind, last in ((_KNOWN, np.uint8), (_RARE, np.uint64)))
            # the training texts' occurrences are the counts
            word, word_n = np.unique(word2, return_counts=True)
            ngrams, n = np.unique(np.concatenate([key, key2]), return_counts=True)
            lm = filled(np.concatenate([word, ngrams]), np.concatenate([word_n, n]), base, bits_an_entry)
            del ngrams, n

            def found(key: np.ndarray, lm: LogFilter = lm) -> np.ndarray:
                unique, of = np.unique(key, return_inverse=True)
                return lm.count_of(lm.steps(unique))[of]

            out = []
            for (key, row, q), (key2, row2, word2) in (((key, row, q), (key2, row2, word2)), (_of(held, _KNOWN_HELD, np.uint64, np.uint64, np.uint8), _of(held, _RARE_HELD, np.uint64, np.uint64, np.uint64))):
                out.append((row, np.zeros(len(row)), np.zeros(len(row), bool), np.log10(found(key) + prior * alone(lm.count_of(q.astype(np.int64))))))
                n = _lookup(word, word_n, word2)
                out.append((row2, np.log10(n + 1.0), n > 0, np.log10(found(key2) + prior * alone(found(word2))) - np.log10(_lookup(behind, behind_mass, word2) + prior)))
            row, part, known, model_part = (np.concatenate(c) for c in zip(*out, strict=True))
            out.clear()
            row, part, known, model_part = _summed(row, part, known.astype(np.int32), model_part)
            if len(row):
                sums = np.zeros(len(row), [("part", np.float64), ("known", np.int32)])
                sums["part"], sums["known"] = part, known
                yield packed(0, _place(row, places), row, sums, model_part)

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, held in places_of(batches):
            row, sums, model_part = _of(held, 0, np.uint64, np.dtype([("part", np.float64), ("known", np.int32)]), np.float64)
            row, part, known, model_part = _summed(row, sums["part"], sums["known"].astype(np.int64), model_part)
            give_back()
            yield pa.RecordBatch.from_arrays([pa.array(row.view(np.int64)), pa.array(part), pa.array(known), pa.array(model_part)], ["row", "part", "known", "model_part"])

    meeting = pair_rows.filter(F.col("kind") == _BEHIND).unionByName(source.select("text", "held", "row").mapInArrow(probes, _PACKED))
    sums = sorted_places(sorted_places(meeting).mapInArrow(met, _PACKED)).mapInArrow(summed, "row bigint, part double, known bigint, model_part double")
    unseen = math.log10(total + kinds + 1.0)

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (common_key, common_n), (common_mass, hot_key, hot_n) = words_.value, model.value
        for part in slices(batches, "text", budget // 2):
            give_back()
            word, before, bounds = with_before(part.column("text"))
            n, first = np.diff(bounds), bounds[:-1]
            exact = _lookup(common_key, common_n, word)
            # a text's tokens are the words before its tokens as well, in another order
            own = np.where(exact > 0, -np.log10(_lookup(common_key, common_mass, word) + prior), 0.0)
            joint = _lookup(hot_key, hot_n, _pair(before, word))
            at = np.flatnonzero(joint)
            own[at] += np.log10(steps_of.count_of(steps_of.step_of(joint[at])) + prior * alone(steps_of.count_of(steps_of.step_of(exact[at]))))
            known, common_base, model_score = (np.add.reduceat(v, first) for v in ((exact > 0).astype(np.int64), np.log10(exact + 1.0), own))
            yield pa.RecordBatch.from_arrays([part.column("id"), part.column("held"), part.column("row"), pa.array(n), pa.array(known), pa.array(common_base), pa.array(model_score)], ["id", "held", "row", "n_tokens", "known_common", "base_common", "score_common"])

    kind = docs.schema[id_col].dataType.simpleString()
    scores = source.mapInArrow(scored, f"id {kind}, held boolean, row bigint, n_tokens bigint, known_common bigint, base_common double, score_common double")
    # rows that repeat have one key and share their sums equally; each stays a row of its own, however many there are
    repeats = source.groupBy("row").agg(F.count("*").alias("copies")).filter("copies > 1").withColumnRenamed("row", "of")
    joined = scores.join(sums, "row", "left").join(repeats, F.col("row") == F.col("of"), "left").withColumn("copies", F.coalesce("copies", F.lit(1)))
    return joined.select(
        F.col("id").alias(id_col), F.col("held").alias("held_out"), "n_tokens", (F.col("known_common") + F.coalesce(F.col("known") / F.col("copies"), F.lit(0)).cast("bigint")).alias("n_known"), F.lit(int(total)).cast("bigint").alias("train_tokens"),
        (F.col("base_common") + F.coalesce(F.col("part") / F.col("copies"), F.lit(0.0)) - F.col("n_tokens") * F.lit(unseen)).alias("base_score"),
        (F.col("score_common") + F.coalesce(F.col("model_part") / F.col("copies"), F.lit(0.0))).alias("score"),
    )
