"""SimHash near-duplicates by bit-sliced comparison (operator 8).

A fingerprint has a bit set where over half of the text's shingle hashes have it. Equal fingerprints are one class;
only classes are compared. Candidates meet in tables of fingerprint bits: for a small radius the tables are the blocks
of the pigeonhole principle (a pair within the radius agrees in one block at least, so no link is lost); for a large
one they are sampled bits, so many that a pair at the similarity is missed with a stated probability.

Within a block of fingerprints the bit planes are stored vertically, 64 fingerprints to a word. Each plane's
differences are added to all distances of the block at once by a carry-save counter, a few words of carry bits that
start so that they overflow beyond the radius; columns are abandoned as soon as every distance in them has overflowed.
A block gives a spanning star of each linked group, never its pairs, and the stars are joined into components by
contraction rounds on tables in the shared folder. Hot buckets are split into sub-blocks that meet pairwise.

For near copies at a stated similarity the fingerprints only propose: a block gives a spanning forest of least distances
instead, whose edges are the likeliest to hold up, and each edge is verified on the two sets of shingles. The text of an
edge's node of lower degree goes to the other one, which holds its own set once for some hundreds of edges; so a group
of thousands costs as many comparisons as it has members, and no task gets all of them.

Null and empty texts have fingerprint zero, linked like any other. Rows of one id and equal text are one document;
rows with a null id keep their fingerprint and get the component of an equal one, or null. Columns other than the id
and the text are not read. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import binaries, give_back, mixed, raw, slices, word_hashes, words, written


def shingle_bits(text: bytes, words: int, bits: int) -> np.ndarray:
    """The hashes of all shingles of the text, one row of bytes each; XXH64 with seed 42 for 64 bits, XXH3 beyond."""
    parts = text.split()  # bytes.split: the six separators of the contract
    canon = b" ".join(parts)
    if not parts:
        return np.zeros((0, bits // 8), np.uint8)
    ends = np.cumsum([len(p) for p in parts]) + np.arange(len(parts))
    starts = np.concatenate([[0], ends[:-1] + 1])
    n = max(1, len(parts) - words + 1)
    spans = zip(starts[:n].tolist(), ends[-n:].tolist(), strict=True)
    if bits == 64:
        hashes = np.fromiter([xxhash.xxh64_intdigest(canon[a:b], 42) for a, b in spans], np.uint64, n)
        return hashes.view(np.uint8).reshape(n, 8)
    shingles = [canon[a:b] for a, b in spans]
    runs = [np.frombuffer(b"".join([xxhash.xxh3_128_digest(s, seed) for s in shingles]), np.uint8).reshape(n, 16) for seed in range(bits // 128)]
    return np.concatenate(runs, axis=1)


def fingerprints(docs: DataFrame, words: int = 3, bits: int = 64, id_col: str = "doc_id", text_col: str = "text", budget: int = 1 << 20) -> DataFrame:
    """id and fp (binary, little-endian, bits / 8 bytes) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, text_col, budget * 64 // bits):  # a shingle takes a byte for each bit
            hashes = [shingle_bits((t or "").encode().lower(), words, bits) for t in part.column(text_col).to_pylist()]
            counts = np.array([len(h) for h in hashes])
            out = np.zeros((len(hashes), bits), bool)
            filled = np.flatnonzero(counts)
            if len(filled):
                planes = np.unpackbits(np.concatenate(hashes), axis=1, bitorder="little")
                first = np.concatenate([[0], np.cumsum(counts[filled])[:-1]])
                out[filled] = 2 * np.add.reduceat(planes, first, axis=0, dtype=np.int32) > counts[filled, None]
            packed = np.packbits(out, axis=1, bitorder="little")
            give_back()
            yield pa.RecordBatch.from_arrays([part.column(id_col), binaries([r.tobytes() for r in packed])], [id_col, "fp"])

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {docs.schema[id_col].dataType.simpleString()}, fp binary")


def linked(block: np.ndarray, radius: int, rows: int = 256) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (i < j) of the block's fingerprints (rows of bytes) at most radius bits apart, for some rows i at a time."""
    n, bits = len(block), block.shape[1] * 8
    width = -(-n // 64)
    set_ = np.zeros((bits, width * 64), np.uint8)
    set_[:, :n] = np.unpackbits(block, axis=1, bitorder="little").T
    planes = np.ascontiguousarray(np.packbits(set_, axis=1, bitorder="little")).view(np.uint64)
    counters = max(1, (radius + 1 - 1).bit_length())
    start = (1 << counters) - (radius + 1)
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    for at in range(0, n, rows):
        own = np.arange(at, min(n, at + rows))
        low = at // 64  # columns wholly left of the rows hold no pair i < j
        live = np.arange(low, width)
        lanes = np.arange(low * 64, width * 64)
        hidden = (lanes[None, :] <= own[:, None]) | (lanes[None, :] >= n)
        over = np.ascontiguousarray(np.packbits(hidden, axis=1, bitorder="little")).view(np.uint64).copy()
        count = [np.full(over.shape, full if start >> c & 1 else np.uint64(0)) for c in range(counters)]
        flip = np.where(set_[:, own] == 1, full, np.uint64(0))
        for p in range(bits):
            carry = planes[p, live][None, :] ^ flip[p][:, None]
            for c in range(counters):
                held = count[c]
                count[c] = held ^ carry
                carry = held & carry
            over |= carry
            if p % 8 == 7 and p >= radius:
                keep = (over != full).any(axis=0)
                if not keep.all():
                    live, over, count = live[keep], over[:, keep], [c[:, keep] for c in count]
                    if not len(live):
                        break
        if len(live):
            i, j = np.nonzero(np.unpackbits(np.ascontiguousarray(~over).view(np.uint8), axis=1, bitorder="little"))
            if len(i):
                yield own[i], live[j // 64] * 64 + j % 64


def stars(block: np.ndarray, radius: int) -> np.ndarray:
    """For each fingerprint of the block the number of the first one of its linked group."""
    label = np.arange(len(block))
    for i, j in linked(block, radius):
        marks = np.flatnonzero(i[1:] != i[:-1]) + 1
        for own, near in zip(i[np.concatenate([[0], marks])].tolist(), np.split(j, marks), strict=True):
            groups = np.unique(np.append(label[near], label[own]))
            if len(groups) > 1:
                label[np.isin(label, groups[1:])] = groups[0]
    return label


def forest(block: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges (two arrays of numbers) of a spanning forest of least distances over the block's linked fingerprints."""
    pairs = [np.concatenate(p) for p in linked(block, radius)]
    if not pairs:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    nodes = np.unique(np.concatenate(pairs))
    lanes, far = np.ascontiguousarray(block[nodes]).view(np.uint64), np.uint16(0xFFFF)
    best, parent, todo = np.full(len(nodes), far), np.zeros(len(nodes), np.int64), np.ones(len(nodes), bool)
    edges = []
    for _ in range(len(nodes)):
        at = int(np.where(todo, best, far).argmin())
        if not todo[at]:  # what is left hangs on nothing so far
            at = int(todo.argmax())
        if best[at] < far:
            edges.append((parent[at], at))
        todo[at] = False
        distance = np.bitwise_count(lanes ^ lanes[at]).sum(axis=1, dtype=np.uint16)
        nearer = todo & (distance <= radius) & (distance < best)
        best[nearer], parent[nearer] = distance[nearer], at
    if not edges:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    a, b = np.array(edges).T
    return nodes[np.minimum(a, b)], nodes[np.maximum(a, b)]


def exact_tables(radius: int, bits: int, classes: int) -> list[list[int]]:
    """Bit positions of each table such that a pair within the radius agrees in one at least."""
    blocks = radius + 1
    extra = 1
    while blocks < 12 and (bits * extra) / blocks < math.log2(max(2, classes)) - 10:
        blocks, extra = blocks + 1, extra + 1
    from itertools import combinations

    cuts = np.array_split(np.arange(bits), blocks)
    return [np.concatenate([cuts[b] for b in chosen]).tolist() for chosen in combinations(range(blocks), extra)]


def sampled_tables(share: float, bits: int, classes: int, miss: float = 0.01, least: int = 14) -> list[list[int]]:
    """Sampled bit positions: a pair that differs in the share of its bits is missed with the probability at most."""
    width = max(least, round(math.log2(max(2, classes))) - 5)
    tables = math.ceil(math.log(miss) / math.log1p(-((1 - share) ** width)))
    draw = np.random.default_rng(8)
    return [draw.choice(bits, width, replace=False).tolist() for _ in range(tables)]


def class_links(classes: DataFrame, radius: int, tables: list[list[int]], bits: int, split: int = 1024, nearest: bool = False) -> DataFrame:
    """a, b: spanning stars of what is linked among the classes (columns node bigint, fp binary); or, with nearest,
    spanning forests of least distances."""

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = [1 << np.arange(len(t), dtype=np.int64) for t in tables]
        for batch in batches:
            for at in range(0, batch.num_rows, 20_000):
                part = batch.slice(at, 20_000)
                node, fp = part.column("node"), part.column("fp")
                planes = np.unpackbits(np.frombuffer(b"".join(fp.to_pylist()), np.uint8).reshape(-1, bits // 8), axis=1, bitorder="little")
                for t, chosen in enumerate(tables):
                    yield pa.RecordBatch.from_arrays([node, fp, pa.array(np.full(part.num_rows, t, np.int32)), pa.array(planes[:, chosen].astype(np.int64) @ weights[t])], ["node", "fp", "tab", "key"])

    def compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def links(nodes: list[np.ndarray], fps: list[np.ndarray]) -> pa.RecordBatch:
            node, fp = np.concatenate(nodes), np.concatenate(fps)
            order = np.argsort(node, kind="stable")
            node, fp = node[order], fp[order]
            if nearest:
                a, b = forest(fp, radius)
                return pa.RecordBatch.from_arrays([pa.array(node[a]), pa.array(node[b])], ["a", "b"])
            label = stars(fp, radius)
            far = np.flatnonzero(label != np.arange(len(label)))
            return pa.RecordBatch.from_arrays([pa.array(node[label[far]]), pa.array(node[far])], ["a", "b"])

        # buckets are small or split: whole ones are put together until a block is full. What lies in one block
        # is compared, bucket or not, which is never wrong
        nodes, fps, held, last = [], [], 0, None
        for batch in batches:
            if not batch.num_rows:
                continue
            key = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("tab", "key", "i", "j")], axis=1)
            node = batch.column("node").to_numpy(zero_copy_only=False)
            fp = np.frombuffer(b"".join(batch.column("fp").to_pylist()), np.uint8).reshape(-1, bits // 8)
            marks = np.concatenate([[0], np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1, [len(key)]])
            for a, b in zip(marks[:-1].tolist(), marks[1:].tolist(), strict=True):
                this = tuple(key[a].tolist())
                if this != last and held and held + (b - a) > 512:
                    yield links(nodes, fps)
                    nodes, fps, held = [], [], 0
                nodes.append(node[a:b])
                fps.append(fp[a:b])
                held, last = held + b - a, this
        if held:
            yield links(nodes, fps)
        give_back()

    rows = classes.select("node", "fp").mapInArrow(keyed, "node bigint, fp binary, tab int, key bigint")
    hot = written(rows.groupBy("tab", "key").count().filter(F.col("count") > split).select(F.col("tab").alias("t"), F.col("key").alias("k"), F.ceil(F.col("count") / split).cast("int").alias("c")), "simhash-hot")
    joined = rows.join(hot, (F.col("tab") == F.col("t")) & (F.col("key") == F.col("k")), "left").drop("t", "k")
    own = F.pmod(F.xxhash64("node"), F.coalesce("c", F.lit(1))).cast("int")
    met = joined.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.coalesce("c", F.lit(1)) - 1)))
    met = met.select("node", "fp", "tab", "key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
    return met.repartition("tab", "key", "i", "j").sortWithinPartitions("tab", "key", "i", "j").mapInArrow(compared, "a bigint, b bigint")


def components(edges: DataFrame) -> DataFrame:
    """node, root: the least node of its component, for every node of the edges (a, b: bigint).

    Each round every node goes to the least of its neighbours and itself, by id at first and by a hash of the id and
    the round afterwards, and edges are carried over; a constant share of the nodes is expected to go in each."""
    maps, turn = [], 0
    edges = written(edges.distinct(), "edges")
    while edges.take(1):
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        if turn:
            order = lambda c, t=turn: F.xxhash64(c, F.lit(t))
            best = F.min(F.struct(order("b").alias("o"), F.col("b").alias("to")))
            goes = both.groupBy("a").agg(best.alias("m")).select("a", F.when(F.col("m.o") < order("a"), F.col("m.to")).otherwise(F.col("a")).alias("to"))
        else:
            goes = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("to"))
        goes = written(goes.select(F.col("a").alias("node"), "to"), "goes")
        maps.append(goes)
        at_a, at_b = goes.select(F.col("node").alias("a"), F.col("to").alias("x")), goes.select(F.col("node").alias("b"), F.col("to").alias("y"))
        edges = written(edges.join(at_a, "a").join(at_b, "b").filter("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "edges")
        turn += 1
    if not maps:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
    found = maps[0]
    for later in maps[1:]:
        step = later.select(F.col("node").alias("to"), F.col("to").alias("then"))
        found = found.join(step, "to", "left").select("node", F.coalesce("then", "to").alias("to"))
    found = written(found, "components")
    least = found.groupBy("to").agg(F.min(F.least("node", "to")).alias("root"))
    return found.join(written(least, "roots"), "to").select("node", "root")


def near_duplicates(docs: DataFrame, words: int = 3, radius: int = 3, bits: int = 64, share: float | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, fp (binary), component_id: the least id that is reachable by links of at most radius differing bits.

    With share, candidates come from sampled_tables for pairs that differ in that share of the bits."""
    prints = written(fingerprints(docs, words, bits, id_col, text_col), "fingerprints")
    classes = written(prints.groupBy("fp").agg(F.min(F.col(id_col).cast("bigint")).alias("node")), "classes")
    n = classes.count()
    tables = exact_tables(radius, bits, n) if share is None else sampled_tables(share, bits, n)
    roots = components(class_links(classes.filter("node is not null"), radius, tables, bits))
    groups = written(classes.join(roots, "node", "left").select(F.col("fp").alias("of"), F.coalesce("root", "node").alias("component_id")), "groups")
    return prints.join(groups, F.col("fp") == F.col("of"), "left").select(id_col, "fp", "component_id")


_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_FACTOR = np.uint64(0x9E3779B97F4A7C15)


def shingle_sets(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of each text the distinct hashes of its shingles in order (one array, and where each text begins, with the total
    at the end), and the hashes of all its words in turn (two numbers a text). Fewer words than width are one shingle."""
    data, offsets = raw(column)
    data = _LOWER[data]
    begin, end, first = words(data, offsets)
    hashes, n = word_hashes(data, begin, end), len(begin)
    row = np.repeat(np.arange(len(column)), np.diff(first))
    place, rest, grams = np.arange(n) - first[:-1][row], first[1:][row] - np.arange(n), np.zeros(n, np.uint64)
    for k in range(min(width, n)):
        grams[: n - k] = np.where(rest[: n - k] > k, grams[: n - k] * _FACTOR + hashes[k:], grams[: n - k])
    lead = first[:-1][np.diff(first) > 0]
    whole = rest >= width
    whole[lead] = True
    grams, row = mixed(grams[whole]), row[whole]
    order = np.lexsort((grams, row))
    grams, row = grams[order], row[order]
    new = np.concatenate([[True], (grams[1:] != grams[:-1]) | (row[1:] != row[:-1])]) if len(grams) else np.zeros(0, bool)
    grams, row = grams[new], row[new]
    # a polynomial of the words for each of two factors: texts of equal words have equal ones
    texts = np.zeros((len(column), 2), np.uint64)
    for k, salt in enumerate((np.uint64(0xD6E8FEB86659FD93), np.uint64(0xC2B2AE3D27D4EB4F))):
        if len(lead):
            texts[np.diff(first) > 0, k] = np.add.reduceat(mixed(hashes ^ mixed(place.astype(np.uint64) * _FACTOR + salt)), lead)
    return grams, np.searchsorted(row, np.arange(len(column) + 1)), texts.view(np.int64)


def set_fingerprints(docs: DataFrame, width: int, bits: int, id_col: str, text_col: str, budget: int = 1 << 18) -> DataFrame:
    """id, hi, lo (equal for equal words), fp (binary): SimHash over each text's distinct shingles, bits times."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text", budget):
            give_back()
            grams, first, texts = shingle_sets(part.column("text"), width)
            out, filled = np.zeros((part.num_rows, bits), bool), np.flatnonzero(np.diff(first))
            if len(filled):
                lanes = np.stack([mixed(grams ^ np.uint64((k + 1) * 0xD1B54A32D192ED03 & 0xFFFFFFFFFFFFFFFF)) for k in range(bits // 64)], axis=1)
                planes = np.unpackbits(lanes.view(np.uint8).reshape(len(grams), bits // 8), axis=1, bitorder="little")
                out[filled] = 2 * np.add.reduceat(planes, first[:-1][filled], axis=0, dtype=np.int32) > np.diff(first)[filled, None]
            packed = np.packbits(out, axis=1, bitorder="little")
            yield pa.RecordBatch.from_arrays([part.column("id"), pa.array(texts[:, 0]), pa.array(texts[:, 1]), binaries([r.tobytes() for r in packed])], ["id", "hi", "lo", "fp"])

    return docs.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).cast("binary").alias("text")).mapInArrow(run, "id bigint, hi bigint, lo bigint, fp binary")


def likely(rows: DataFrame, id_col: str, keys: DataFrame, bits: int = 1 << 24) -> DataFrame:
    """The rows whose id is among the keys (one column), and few others, found without moving a row: by a bitmap of the
    keys' hashes, whose size is fixed (2 MB), in parts of 4 KB that are broadcast."""
    part = 1 << 15
    key = keys.columns[0]
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(bits))
    held = keys.groupBy(F.floor(place(key) / part).alias("likely_part")).agg(F.bitmap_construct_agg(F.pmod(place(key), F.lit(part))).alias("likely_bits"))
    bit = F.pmod(place(id_col), F.lit(part))
    byte = F.conv(F.hex(F.substring("likely_bits", (F.floor(bit / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    among = (F.floor(place(id_col) / part) == F.col("likely_part")) & (F.getbit(byte, F.pmod(bit, F.lit(8)).cast("int")) == 1)
    return rows.join(F.broadcast(written(held, "likely")), among).drop("likely_part", "likely_bits")


def verified(edges: DataFrame, docs: DataFrame, similarity: float, width: int, id_col: str, text_col: str, split: int = 256, budget: int = 1 << 18) -> DataFrame:
    """The edges (a, b: ids) whose texts share that part of all their distinct shingles, or more.

    Rows of one id are one document, which is as similar as the most similar of its texts."""
    degree = edges.select(F.col("a").alias("x")).unionByName(edges.select(F.col("b").alias("x"))).groupBy("x").agg(F.count("*").alias("n"))
    at_a, at_b = degree.select(F.col("x").alias("a"), F.col("n").alias("na")), degree.select(F.col("x").alias("b"), F.col("n").alias("nb"))
    met = edges.join(at_a, "a").join(at_b, "b")
    swap = F.col("na") < F.col("nb")
    # home has the higher degree; its edges are dealt to as many parts as they need
    dealt = met.select(F.when(swap, F.col("b")).otherwise(F.col("a")).alias("home"), F.when(swap, F.col("a")).otherwise(F.col("b")).alias("leaf"), F.ceil(F.greatest("na", "nb") / split).cast("int").alias("parts"))
    dealt = written(dealt.withColumn("part", F.pmod(F.xxhash64("leaf"), F.col("parts")).cast("int")), "near-edges")
    homes = dealt.select(F.col("home").alias("node"), "home", "part", F.lit(0).alias("kind")).distinct()
    roles = homes.unionByName(dealt.select(F.col("leaf").alias("node"), "home", "part", F.lit(1).alias("kind")))
    texts = docs.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).cast("binary").alias("text"))
    # of all texts only those of some edge are shuffled, and few others
    sent = likely(texts, "id", roles.select("node")).join(roles, F.col("id") == F.col("node")).select("home", "part", "kind", "node", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        home, own = None, []
        for batch in slices(batches, "text", budget):
            give_back()
            grams, first, _ = shingle_sets(batch.column("text"), width)
            a, b = [], []
            for row, (to, part, kind, node) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("home", "part", "kind", "node")), strict=True)):
                these = grams[first[row] : first[row + 1]]
                if home != (to, part):
                    home, own = (to, part), []
                if not kind:
                    own.append(these.copy())
                    continue
                for other in own:
                    small, large = sorted((len(these), len(other)))
                    if small < similarity * large * (1 - 1e-12):
                        continue
                    both = len(np.intersect1d(these, other, assume_unique=True))
                    if both >= similarity * (small + large - both) * (1 - 1e-12):
                        a.append(min(to, node))
                        b.append(max(to, node))
                        break
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return sent.repartition("home", "part").sortWithinPartitions("home", "part", "kind").mapInArrow(run, "a bigint, b bigint")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: float = 0.8, bits: int = 256) -> DataFrame:
    """The rows whose id is the least of its group, by default at five words and a similarity of 0.8; all columns stay.

    Texts of equal words are one class. Fingerprints that differ in as many bits as the similarity makes likely (2.6
    standard deviations more than the mean) propose pairs of classes, the shingle sets decide. Rows of one id are one
    document and stay or go together; rows with a null id stay."""
    share = math.acos(2 * similarity / (1 + similarity)) / math.pi
    radius = math.ceil(bits * share + 2.6 * math.sqrt(bits * share * (1 - share)))
    prints = written(set_fingerprints(docs, width, bits, id_col, text_col), "near-fingerprints")
    classes = written(prints.filter("id is not null").groupBy("hi", "lo", "fp").agg(F.min("id").alias("node")), "near-classes")
    proposed = class_links(classes, radius, sampled_tables(share, bits, classes.count()), bits, nearest=True).filter("a <> b").distinct()
    roots = components(verified(written(proposed, "near-proposed"), docs, similarity, width, id_col, text_col))
    # a class whose least id is its group's least keeps that id alone
    groups = classes.join(roots, "node", "left").select(F.col("hi").alias("hi0"), F.col("lo").alias("lo0"), F.coalesce("root", "node").alias("root"))
    gone = prints.join(groups, (F.col("hi") == F.col("hi0")) & (F.col("lo") == F.col("lo0"))).filter("id <> root").select(F.col("id").alias("gone")).distinct()
    gone = written(gone, "near-gone")
    gone = gone.select(F.col("gone").alias(f"gone_{'_'.join(docs.columns)}"))  # no column of docs has this name
    return docs.join(gone, F.col(id_col).cast("bigint") == F.col(gone.columns[0]), "left_anti")
