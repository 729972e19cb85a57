"""Toxicity scores from a weighted lexicon matched by Aho-Corasick.

Texts are folded first: lower case, look-alike letters of other scripts, digits
and signs that stand for letters, invisible characters. The lexicon holds whole
words and word stems with log-odds weights, learnt from labelled rows; the
automaton finds them at word starts in one pass over the whole text. Hits inside
exception phrases do not count. The sum of weights, as such and by length, goes
through a fitted logistic curve.

Nulls: a null text is empty and gets the score of a text without hits; a null
doc_id is scored and never used for learning; null labels are ignored. Repeated
label rows count once each. With no labelled rows the lexicon is empty and all
scores are equal. Ties: of entries that start at one place the heaviest counts.
Very long texts are folded and matched whole. Empty tables give empty results.
Extra columns are not read.

The lexicon holds every entry of the labelled sample that qualifies. The sample's
bound is ``sample_rows``; an entry stands in ``least_support`` toxic rows at least,
so there are at most a ``least_support``-th as many entries as the sample has
distinct words and stems by row.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, ship, text_of

ship(__name__)

# Characters read as the Latin letter they look like (l and i, and what stands for either, fold together).
LOOKALIKES = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ѕ": "s", "ј": "j", "ԁ": "d", "һ": "h", "к": "k", "м": "m", "т": "t", "в": "b", "н": "h", "г": "r", "п": "n", "и": "u",
    "α": "a", "ε": "e", "ο": "o", "ρ": "p", "ι": "i", "κ": "k", "ν": "v", "τ": "t", "υ": "u", "χ": "x", "ω": "w", "η": "n", "ս": "u", "օ": "o", "ո": "n", "ց": "g",
    "0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g", "6": "b", "2": "z", "l": "i", "ı": "i", "ⅼ": "i",
}
# Signs read as letters when letters stand on both sides.
SIGNS = {"@": "a", "$": "s", "!": "i", "|": "i", "€": "e"}
# Phrases in which a lexicon word is harmless.
EXCEPTIONS = ["trash can", "trash bin", "trash bag", "trash collection", "clown fish", "idiot proof", "pond scum", "stupid simple"]

_INVISIBLE = dict.fromkeys([*range(0x300, 0x370), 0xAD, 0x200B, 0x200C, 0x200D, 0x2060, 0xFEFF])
_WIDE = {0xFF01 + i: chr(0x21 + i) for i in range(94)}
_STYLED = {base + i: chr(97 + i % 26) for base in (0x1D400, 0x1D434, 0x1D468, 0x1D4D0, 0x1D56C, 0x1D5A0, 0x1D5D4, 0x1D608, 0x1D63C, 0x1D670) for i in range(52)}
_SHAPES = _INVISIBLE | _WIDE | _STYLED
_TABLE = {ord(k): v for k, v in LOOKALIKES.items()}
_SIGN = re.compile(r"(?<=[^\W_])[@$!|€]+(?=[^\W_])")
_GAP = re.compile(r"[\W_]+")
_SHAPED = re.compile("[­̀-ͯ​-‍⁠﻿！-～\U0001d400-\U0001d7ff]")


def fold(text: str) -> str:
    """Folded words, each with one space before and after."""
    if _SHAPED.search(text):
        text = text.translate(_SHAPES)
    text = _SIGN.sub(lambda m: "".join(SIGNS[c] for c in m[0]), text.lower())
    return f" {_GAP.sub(' ', text.translate(_TABLE)).strip()} "


@dataclass(frozen=True)
class ToxicityParams:
    sample_rows: int = 10_000  # labelled rows that the lexicon is learnt from, at most
    least_support: int = 4  # toxic rows that an entry must stand in
    least_odds: float = 2.5  # log-odds that an entry must have
    stem_lengths: tuple[int, ...] = (4, 5, 6, 7)
    threshold: float = 0.3


@dataclass
class Lexicon:
    weights: dict[str, float] = field(default_factory=dict)  # ' word ' or ' stem'
    bias: float = -2.0
    slopes: tuple[float, float] = (0.0, 0.0)

    def matcher(self):
        import ahocorasick

        found = ahocorasick.Automaton()
        for word, weight in self.weights.items():
            found.add_word(word, (len(word), weight))
        for phrase in EXCEPTIONS:
            found.add_word(fold(phrase), (len(fold(phrase)), None))
        found.make_automaton()
        return found


def measures(folded: str, automaton) -> tuple[float, float]:
    """(sum of weights, the same by 100 words) of the hits outside exception phrases; one hit a word start, the heaviest."""
    hits: dict[int, float] = {}
    free: list[tuple[int, int]] = []
    for end, (length, weight) in automaton.iter(folded):
        start = end - length + 1
        if weight is None:
            free.append((start, end))
        elif weight > hits.get(start, 0.0):
            hits[start] = weight
    for a, b in free:
        for start in [s for s in hits if a <= s < b]:
            del hits[start]
    total = sum(hits.values())
    return total, 100.0 * total / max(20, folded.count(" ") - 1)


def _curve(x: np.ndarray) -> np.ndarray:
    return np.stack([np.ones(len(x)), np.log1p(x[:, 0]), np.log1p(x[:, 1])], axis=1)


def labelled_sample(docs: DataFrame, labels: DataFrame, params: ToxicityParams) -> DataFrame:
    """text and label of at most ``sample_rows`` labelled rows outside the held-out quarter, the same ones in each run."""
    ids = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).select("doc_id", F.col("toxic").cast("int").alias("toxic"))
    ids = ids.orderBy(F.xxhash64("doc_id"), "doc_id", "toxic").limit(params.sample_rows)
    return docs.select("doc_id", text_of().alias("text")).join(F.broadcast(ids), "doc_id").select("text", "toxic")


def held_out():
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def learn(docs: DataFrame, labels: DataFrame, params: ToxicityParams = ToxicityParams()) -> Lexicon:
    """Fit entries and curve on the bounded sample. Counts are summed on the executors; only entries that qualify reach the driver."""
    sample = labelled_sample(docs, labels, params)
    stems = params.stem_lengths

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        yes, no, rows = Counter(), Counter(), [0, 0]
        for batch in batches:
            for text, toxic in zip(batch["text"], batch["toxic"]):
                words = set(fold(text).split())
                entries = {f" {w} " for w in words} | {f" {w[:n]}" for w in words for n in stems if len(w) >= n}
                (yes if toxic else no).update(entries)
                rows[bool(toxic)] += 1
        yes[""], no[""] = rows[1], rows[0]
        keys = list(yes.keys() | no.keys())
        for at in range(0, len(keys), 100_000):
            part = keys[at:at + 100_000]
            yield pd.DataFrame({"entry": part, "yes": [yes[k] for k in part], "no": [no[k] for k in part]})

    tables = Scratch(docs.sparkSession)
    counts = tables.put(sample.mapInPandas(count, "entry string, yes long, no long").groupBy("entry").agg(F.sum("yes").alias("yes"), F.sum("no").alias("no")))
    rows = next(((r["yes"], r["no"]) for r in counts.where("entry = ''").collect()), (0, 0))
    if not rows[0] or not rows[1]:
        tables.clear()
        return Lexicon()
    weight = F.log((F.col("yes") + 0.5) / (rows[0] + 1)) - F.log((F.col("no") + 0.5) / (rows[1] + 1))
    entries = counts.where((F.col("entry") != "") & (F.col("yes") >= params.least_support)).select("entry", F.round(weight, 9).alias("weight")).where(F.col("weight") >= params.least_odds).collect()
    lexicon = Lexicon({r["entry"]: r["weight"] for r in sorted(entries, key=lambda r: r["entry"])})
    tables.clear()

    def features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        automaton = lexicon.matcher()
        for batch in batches:
            pairs = [measures(fold(t), automaton) for t in batch["text"]]
            yield pd.DataFrame({"total": [p[0] for p in pairs], "rate": [p[1] for p in pairs], "toxic": batch["toxic"].to_numpy()})

    seen = sample.mapInPandas(features, "total double, rate double, toxic int").toPandas()
    x, y = _curve(seen[["total", "rate"]].to_numpy(float)), seen["toxic"].to_numpy(float)
    beta = np.zeros(3)
    for _ in range(50):  # Newton steps with a ridge
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(3), x.T @ (y - p) - 1e-2 * beta)
        beta = beta + step
        if np.abs(step).max() < 1e-9:
            break
    lexicon.bias, lexicon.slopes = float(round(beta[0], 6)), (float(round(beta[1], 6)), float(round(beta[2], 6)))
    return lexicon


def score_toxicity(docs: DataFrame, lexicon: Lexicon, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted, and the weight of the hits; narrow, one pass over whole texts."""
    def score(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        automaton, beta = lexicon.matcher(), np.array([lexicon.bias, *lexicon.slopes])
        for batch in batches:
            x = np.array([measures(fold(t), automaton) for t in batch["text"]], float).reshape(-1, 2)
            batch["score"] = 1 / (1 + np.exp(-np.clip(_curve(x) @ beta, -30, 30)))
            batch["weight"] = x[:, 0]
            yield batch.drop(columns="text")

    rows = docs.select("doc_id", held_out().alias("held_out"), text_of().alias("text"))
    return rows.mapInPandas(score, "doc_id long, held_out boolean, score double, weight double").select(
        "doc_id", "held_out", "score", F.when(F.col("score") >= threshold, 1).otherwise(0).alias("predicted"), "weight")
