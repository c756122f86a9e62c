"""Language identification by hierarchical discrimination (operator 6).

A text is a vector of hashed byte pairs and triples of its lower-cased words. The family of its language is decided
first, by a linear machine for each family against the rest; within the family, a linear support vector machine for
each pair of languages votes. All machines are trained here, by dual coordinate descent on a bounded sample of the
labelled rows; nothing but the text enters a prediction.

Null text and texts without a letter are "und" with score 0; so is every text if there is no labelled row to learn
from. Rows may repeat. Columns other than the id, the text and the label are not read. An empty table gives an empty
result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import give_back, slices

#: ISO 639-1 codes of each family; a label in none of them is a family of its own.
FAMILIES = {
    "germanic": ("af", "da", "de", "en", "fy", "is", "lb", "nb", "nl", "nn", "no", "sv"),
    "romance": ("ca", "es", "fr", "gl", "it", "oc", "pt", "ro"),
    "slavic": ("be", "bg", "bs", "cs", "hr", "mk", "pl", "ru", "sk", "sl", "sr", "uk"),
    "baltic": ("lt", "lv"),
    "uralic": ("et", "fi", "hu"),
    "turkic": ("az", "kk", "ky", "tr", "tt", "uz"),
    "indic": ("bn", "gu", "hi", "mr", "ne", "pa", "ur"),
    "celtic": ("br", "cy", "ga", "gd"),
}
UNDECIDED = "und"
_LETTER = re.compile(r"[^\W\d_]")
#: Bytes that are no part of a word in any script become spaces.
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[[b for b in range(128) if not chr(b).isalpha()]] = 32


def family_of(label: str) -> str:
    return next((f for f, codes in FAMILIES.items() if label.lower().split("-")[0] in codes), label)


def vectors(texts: list[str], width: int = 4096) -> np.ndarray:
    """A row of unit length for each text: square roots of the counts of hashed byte pairs and triples."""
    parts = [b" " + t.lower().encode("utf-8", "replace") + b" " for t in texts]
    out = np.zeros((len(texts), width), np.float32)
    if not parts:
        return out
    data = _FOLD[np.frombuffer(b"".join(parts), np.uint8)].astype(np.uint32)
    row = np.repeat(np.arange(len(parts)), [len(p) for p in parts])
    shift, counts = np.uint32(32 - (width.bit_length() - 1)), np.zeros(len(texts) * width)
    pair = data[:-1] << np.uint32(8) | data[1:]
    for grams, size in ((pair, 2), (pair[:-1] << np.uint32(8) | data[2:], 3)):
        # what reaches over the end of a text, or lies within a run of spaces, is left out
        within = (row[: len(grams)] == row[size - 1 :]) & (grams != (0x2020 if size == 2 else 0x202020))
        place = (grams[within] + np.uint32(size)) * np.uint32(2654435761) >> shift
        counts += np.bincount(row[: len(grams)][within] * width + place, minlength=len(counts))
    out = np.sqrt(counts).reshape(len(texts), width).astype(np.float32)
    return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)


def svm(x: np.ndarray, y: np.ndarray, cost: float = 4.0, rounds: int = 15, seed: int = 6) -> np.ndarray:
    """Weights (the last one is the bias) of a linear machine with squared hinge loss; y is +1 or -1."""
    weights, alpha, ridge = np.zeros(x.shape[1] + 1), np.zeros(len(x)), 0.5 / cost
    norm, draw = np.einsum("ij,ij->i", x, x) + 1.0 + ridge, np.random.default_rng(seed)
    for _ in range(rounds):
        for k in draw.permutation(len(x)):
            slope = y[k] * (weights[:-1] @ x[k] + weights[-1]) - 1 + ridge * alpha[k]
            new = max(0.0, alpha[k] - slope / norm[k])
            if new != alpha[k]:
                step = (new - alpha[k]) * y[k]
                weights[:-1] += step * x[k]
                weights[-1] += step
                alpha[k] = new
    return weights


@dataclass
class Discriminator:
    """families: names; family_weights: a row each; members: the languages of each; pair_weights by two languages."""

    families: list[str]
    family_weights: np.ndarray
    members: dict[str, list[str]]
    pair_weights: dict[tuple[str, str], np.ndarray]
    width: int

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        names, scores = [UNDECIDED] * len(texts), [0.0] * len(texts)
        able = [k for k, t in enumerate(texts) if t and _LETTER.search(t)] if self.families else []
        for at in range(0, len(able), 256):
            rows = able[at : at + 256]
            x = vectors([texts[k] for k in rows], self.width)
            x = np.hstack([x, np.ones((len(x), 1), np.float32)])
            margin = x @ self.family_weights.T
            which = margin.argmax(axis=1)
            sure = _squash(margin[np.arange(len(x)), which]) if len(self.families) > 1 else np.ones(len(x))
            for f, family in enumerate(self.families):
                own = np.flatnonzero(which == f)
                if not len(own):
                    continue
                langs = self.members[family]
                votes, trust = np.zeros((len(own), len(langs))), np.ones((len(own), len(langs)))
                for (a, b), w in ((p, self.pair_weights[p]) for p in combinations(langs, 2)):
                    p = _squash(x[own] @ w)
                    for lang, share in ((langs.index(a), p), (langs.index(b), 1 - p)):
                        votes[:, lang] += share > 0.5
                        trust[:, lang] = np.minimum(trust[:, lang], share)
                best = (votes + 0.5 * trust).argmax(axis=1)
                for k, lang, t in zip(own.tolist(), best.tolist(), (trust[np.arange(len(own)), best] * sure[own]).tolist(), strict=True):
                    names[rows[k]], scores[rows[k]] = langs[lang], t
        return names, scores


def _squash(margin: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-4 * margin.astype(np.float64)))


def train(docs: DataFrame, text_col: str = "text", label_col: str = "lang", sample: int = 300, width: int = 4096, budget: int = 1 << 20) -> Discriminator:
    """From at most sample rows of each label, those of least hash of the text: what the driver gets is bounded by
    sample times width numbers a label, however long the texts are."""

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, "text", budget):
            x = vectors(part.column("text").to_pylist(), width)
            yield pa.RecordBatch.from_arrays([part.column("label"), pa.array([r.astype(np.float16).tobytes() for r in x], pa.binary())], ["label", "x"])

    labelled = docs.filter(F.col(label_col).isNotNull() & F.col(text_col).rlike(r"\p{L}")).select(F.col(label_col).alias("label"), F.col(text_col).alias("text"))
    # the sample is drawn on hashes alone, first by each label's share of them, then to the row; the texts of the drawn
    # hashes are fetched by a second look at the rows
    hashed = F.shiftrightunsigned(F.xxhash64("text"), 1)
    keyed = labelled.select("label", hashed.alias("h")).distinct()
    sizes = keyed.groupBy("label").count().collect()
    share = F.lit(False)
    for row in sizes:
        share = share | ((F.col("label") == row["label"]) & (F.col("h") / float(1 << 63) < (sample + 4 * sample**0.5 + 20) / row["count"]))
    nth = Window.partitionBy("label").orderBy("h")
    limits = keyed.filter(share).withColumn("nth", F.row_number().over(nth)).filter(F.col("nth") <= sample).groupBy("label").agg(F.max("h").alias("upto")).collect()
    if not limits:
        return Discriminator([], np.zeros((0, width + 1)), {}, {}, width)
    drawn = F.lit(False)
    for row in limits:
        drawn = drawn | ((F.col("label") == row["label"]) & (hashed <= row["upto"]))
    rows = labelled.filter(drawn).mapInArrow(featured, "label string, x binary").dropDuplicates().orderBy("label", "x").collect()
    labels = np.array([r["label"] for r in rows])
    x = np.empty((len(rows), width), np.float32)
    for k, row in enumerate(rows):
        x[k] = np.frombuffer(row["x"], np.float16)
    del rows
    langs = sorted(set(labels.tolist()))
    families = sorted({family_of(lang) for lang in langs})
    group = np.array([family_of(lang) for lang in labels.tolist()])
    weights = np.stack([svm(x, np.where(group == f, 1.0, -1.0)) for f in families]) if len(families) > 1 else np.zeros((1, width + 1))
    members = {f: [lang for lang in langs if family_of(lang) == f] for f in families}
    pairs = {}
    for own in members.values():
        for a, b in combinations(own, 2):
            some = (labels == a) | (labels == b)
            pairs[a, b] = svm(x[some], np.where(labels[some] == a, 1.0, -1.0))
    del x
    give_back()
    return Discriminator(families, weights, members, pairs, width)


def identify(docs: DataFrame, model: Discriminator, keep: list[str], text_col: str = "text", budget: int = 2 << 20, names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """The columns of keep, and prediction and score (under the names) of every row's text."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, text_col, budget):
            give_back()
            langs, scores = held.value.predict(part.column(text_col).to_pylist())
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*keep, *names])

    shape = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*dict.fromkeys([*keep, text_col])).mapInArrow(run, f"{shape}, `{names[0]}` string, `{names[1]}` double")


def learned(docs: DataFrame, held_out: Column, keep: list[str], **options) -> DataFrame:
    """identify() for docs by a model of those of them that are not held out."""
    return identify(docs, train(docs.filter(~F.coalesce(held_out, F.lit(False))), **options), keep)
