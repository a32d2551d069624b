"""Language identification with hyperdimensional profiles.

Every letter has a random vector of +1 and -1. A trigram's vector binds the vectors of its letters,
each permuted by its place; a text's profile bundles (adds) the vectors of its trigrams, and a
language's prototype bundles the profiles of its training texts. A text gets the language whose
prototype has the greatest cosine with its profile.

Letters are lower-cased; all that is not a letter is a gap, and runs of gaps are one gap. A letter's
vector is a hash of its code point, so letters of any script have vectors of their own, alike in
all workers.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.llm.common import column_rows, packed, short_batches, table

DIMENSIONS = 1024
#: Products of letter pairs that a worker remembers: 4 kB each.
PAIRS = 8192
#: Fitting reads about this many labelled texts of each language (all, if there are fewer).
FIT_PER_LANGUAGE = 2000
#: Labels beyond this number are refused: prototypes, 4 kB each, are held by every worker.
MAX_LANGUAGES = 10_000
UNKNOWN = "und"


def letter_vectors(points: np.ndarray) -> np.ndarray:
    """The vectors of code points (0: the gap), a row each: bits of a mixed counter as +1 and -1."""
    words = np.arange(DIMENSIONS // 64, dtype=np.uint64)
    with np.errstate(over="ignore"):
        x = points.astype(np.uint64)[:, None] * np.uint64(0xD1B54A32D192ED03) + (words + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x = x ^ (x >> np.uint64(31))
    bits = np.unpackbits(x.view(np.uint8).reshape(len(points), -1), axis=1, bitorder="little")
    return bits.astype(np.float32) * 2 - 1


class _Letters:
    """Numbers for the letters that a worker has met, 0 for the gap, and vectors by number. Which
    number a letter has makes no difference: sums of vectors are whole numbers below 2 ** 24."""

    def __init__(self) -> None:
        self.letter = np.fromiter((chr(p).isalpha() for p in range(0x110000)), bool, 0x110000)
        self.number = np.zeros(0x110000, np.int32)
        self.rows = letter_vectors(np.zeros(1, np.uint32))
        self.pairs: dict[int, int] = {}
        self.products = np.empty((0, DIMENSIONS), np.float32)

    def numbers(self, points: np.ndarray) -> np.ndarray:
        points = np.where(self.letter[points], points, 0)
        out = self.number[points]
        new = np.unique(points[(out == 0) & (points != 0)])
        if len(new):
            self.number[new] = np.arange(len(self.rows), len(self.rows) + len(new))
            self.rows = np.concatenate((self.rows, letter_vectors(new)))
            out = self.number[points]
        return out

    def bound(self, pairs: np.ndarray) -> np.ndarray:
        """Products of second letters, permuted once, and third ones; pairs hold two numbers each."""
        if len(self.pairs) + len(pairs) > PAIRS:
            self.pairs, self.products = {}, self.products[:0]
        known = self.pairs
        new = [p for p in pairs.tolist() if p not in known]
        if new:
            known.update(zip(new, range(len(self.products), len(self.products) + len(new)), strict=True))
            at = np.array(new)
            self.products = np.concatenate((self.products, np.roll(self.rows[at >> 21], 1, axis=1) * self.rows[at & 0x1FFFFF]))
        return self.products[[known[p] for p in pairs.tolist()]]


@cache
def _letters() -> _Letters:
    return _Letters()


def profile(text: str | None) -> np.ndarray | None:
    """The bundled trigram vectors of a text; None if it has no letter."""
    letters = _letters()
    codes = letters.numbers(np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32))
    if not codes.any():
        return None
    codes = np.concatenate(([0], codes, [0]))
    codes = codes[(codes != 0) | np.concatenate(([True], codes[:-1] != 0))].astype(np.int64)
    if len(codes) < 3:
        return None
    total = np.zeros(DIMENSIONS, np.float32)
    firsts, first = np.unique(codes[:-2], return_inverse=True)
    pairs, pair = np.unique(codes[1:-1] << 21 | codes[2:], return_inverse=True)
    wide = np.roll(letters.rows[firsts], 2, axis=1)
    step = max(1, min(PAIRS, (1 << 22) // len(firsts)))  # pairs at once: texts in large alphabets have many
    if len(pairs) <= step:
        counts = np.bincount(pair * len(firsts) + first, minlength=len(pairs) * len(firsts)).reshape(len(pairs), -1)
        return np.einsum("ij,ij->j", counts.astype(np.float32) @ wide, letters.bound(pairs))
    for at in range(0, len(pairs), step):
        here = (pair >= at) & (pair < at + step)
        n = min(step, len(pairs) - at)
        counts = np.bincount((pair[here] - at) * len(firsts) + first[here], minlength=n * len(firsts)).reshape(n, -1)
        total += np.einsum("ij,ij->j", counts.astype(np.float32) @ wide, letters.bound(pairs[at : at + n]))
    return total


def held_out() -> Column:
    """Whether crc32 of doc_id as text is a multiple of 5; false for a row without doc_id."""
    return F.expr("coalesce(pmod(crc32(cast(cast(doc_id as string) as binary)), 5) = 0, false)")


def fit(docs: DataFrame, per_language: int = FIT_PER_LANGUAGE) -> dict[str, np.ndarray]:
    """Unit prototypes by language, learned from rows with a lang and a text. Rows are drawn by a
    hash of doc_id and text at a rate that gives about per_language texts of each language; what comes to
    the driver is one vector a language. An empty table gives no language."""
    labelled = short_batches(docs).filter(F.col("lang").isNotNull() & F.col("text").isNotNull())
    sizes = labelled.groupBy("lang").count().limit(MAX_LANGUAGES + 1)
    counts = {r["lang"]: r["count"] for r in sizes.collect()}
    if len(counts) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    if not counts:
        return {}
    rates = labelled.sparkSession.createDataFrame([(k, min(1.0, per_language / n)) for k, n in counts.items()], "lang string, rate double")
    draw = F.pmod(F.xxhash64("doc_id", "text", F.lit(7)), F.lit(1 << 20)) < F.col("rate") * (1 << 20)
    # prototypes of at most MAX_LANGUAGES languages: the rates are as many rows
    drawn = labelled.select("doc_id", "lang", "text").join(F.broadcast(rates), "lang").filter(draw).select("lang", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for langs, texts in column_rows(batches):
            for lang, text in zip(langs, texts, strict=True):
                v = profile(text)
                if v is not None and (norm := float(np.linalg.norm(v))):
                    sums[lang] = sums.get(lang, 0) + v.astype(np.float64) / norm
        for lang, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * DIMENSIONS), pa.array(np.arange(DIMENSIONS, dtype=np.int32)), pa.array(np.rint(v * 1e6).astype(np.int64))], ["lang", "at", "x"])

    # Whole numbers, so that sums do not depend on the order of tasks.
    total = drawn.mapInArrow(run, "lang string, at int, x long").groupBy("lang", "at").agg(F.sum("x").alias("x")).toPandas()
    out = {}
    for lang, part in total.groupby("lang"):
        v = np.zeros(DIMENSIONS)
        v[part["at"].to_numpy()] = part["x"].to_numpy()
        if norm := float(np.linalg.norm(v)):
            out[str(lang)] = v / norm
    return dict(sorted(out.items()))


def classify(docs: DataFrame, prototypes: dict[str, np.ndarray], keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, lang_pred, score (and the columns named in keep), one row per row of docs.

    score is the cosine with the winning prototype, at least 0; ties go to the first language in
    alphabetical order. A text that is null or has no letter, or any text if nothing was learned,
    gets lang_pred 'und' and score 0. Only the text decides: null or repeated ids make no
    difference, and columns of any name may be kept."""
    names = list(prototypes)
    wide = np.array([prototypes[k] for k in names], np.float32).reshape(len(names), DIMENSIONS)

    def predict(texts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for some in texts:
            preds, scores = [], []
            for text in some:
                v = profile(text) if names else None
                norm = float(np.linalg.norm(v)) if v is not None else 0.0
                if not norm:
                    preds.append(UNKNOWN)
                    scores.append(0.0)
                    continue
                cosines = wide @ v / norm
                k = int(np.argmax(cosines))
                preds.append(names[k])
                scores.append(float(min(1.0, max(0.0, cosines[k]))))
            yield pd.DataFrame({"lang_pred": preds, "score": scores})

    run = F.pandas_udf(predict, "lang_pred string, score double")
    marked = packed(short_batches(docs), "text").select("row", run(F.col("text")).alias("found"))
    return marked.select("row.doc_id", *[f"row.`{c}`" for c in keep], F.col("found.lang_pred").alias("lang_pred"), F.col("found.score").alias("score"))


def drop_unidentified(docs: DataFrame, prototypes: dict[str, np.ndarray]) -> DataFrame:
    """docs whose language is recognised; all columns as they were. Texts that are null or without
    a letter go; with no prototype nothing does."""
    if not prototypes:
        return docs
    rows = packed(docs, "text").withColumn("doc_id", F.lit(None))
    return classify(rows, prototypes, ("row",)).filter(F.col("lang_pred") != UNKNOWN).select("row.*")


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang").withColumn("held_out", held_out())
    prototypes = fit(docs.filter(~F.col("held_out")))
    return classify(docs, prototypes, ("held_out",)).select("doc_id", "held_out", "lang_pred", "score")
