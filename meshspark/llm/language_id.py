"""Language identification by hyperdimensional profiles.

Every letter has a random bipolar vector of DIMS dimensions; the vector of a letter trigram is the product of its letters'
vectors, each rotated by its place; a text's vector is the sum over its trigrams, and so is a language's over its texts.
The language whose prototype has the largest cosine with the text is the prediction, that cosine the score.

The sums are never formed letter by letter: a prototype is counts of trigrams by language times trigram vectors, and
a batch of texts becomes one matrix of counts times the vectors of the trigrams that the batch holds.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.llm.common import cuts_of, kernel, table

DIMS, SEED = 1024, 20240917
#: Letters apart from 0, which stands for all that isn't a letter: a-z, then ß to ÿ, then the rest by code point modulo OTHERS.
OTHERS = 37
ALPHABET = 1 + 26 + 33 + OTHERS
UNKNOWN = "und"

_classes = None


def classes() -> np.ndarray:
    """Letter number of every code point."""
    global _classes
    if _classes is None:
        out = np.zeros(0x110000, np.int64)
        alpha = np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)
        out[alpha] = 60 + np.flatnonzero(alpha) % OTHERS
        out[97:123] = np.arange(1, 27)
        out[0xDF:0x100] = 27 + np.arange(33)
        out[0xF7] = 0
        _classes = out
    return _classes


def letter_vectors() -> np.ndarray:
    return np.random.default_rng(SEED).integers(0, 2, (ALPHABET, DIMS), dtype=np.int8) * 2 - 1


def trigram_vectors(codes: np.ndarray, letters: np.ndarray) -> np.ndarray:
    a, b, c = codes // ALPHABET**2, codes // ALPHABET % ALPHABET, codes % ALPHABET
    return np.roll(letters, 2, axis=1)[a] * np.roll(letters, 1, axis=1)[b] * letters[c]


def trigrams(text: str | None) -> np.ndarray:
    """Codes of the letter trigrams, one non-letter on either side of the text and of each run of letters; none without a letter."""
    if not text:
        return np.zeros(0, np.int64)
    kinds = classes()[np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)]
    kinds = np.concatenate([[0], kinds, [0]])
    kinds = kinds[(kinds > 0) | np.append(True, kinds[:-1] > 0)]  # one boundary for a run of non-letters
    if len(kinds) < 3:
        return np.zeros(0, np.int64)
    codes = (kinds[:-2] * ALPHABET + kinds[1:-1]) * ALPHABET + kinds[2:]
    return codes[(kinds[1:-1] > 0) | ((kinds[:-2] > 0) & (kinds[2:] > 0))]


@dataclass
class Profiles:
    languages: list[str]
    prototypes: np.ndarray  # languages by DIMS, of length one

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        codes = [trigrams(t) for t in texts]
        sizes = np.array([len(c) for c in codes])
        langs, scores = [UNKNOWN] * len(texts), np.zeros(len(texts))
        if not sizes.sum() or not self.languages:
            return langs, scores
        every = np.concatenate(codes)
        place = np.zeros(ALPHABET**3, np.int32)
        place[every] = 1
        kinds = np.flatnonzero(place)
        place[kinds] = np.arange(len(kinds))
        at = place[every]
        vectors = trigram_vectors(kinds, letter_vectors()).astype(np.float32)
        doc = np.repeat(np.arange(len(texts)), sizes)
        count = np.bincount(doc * len(kinds) + at, minlength=len(texts) * len(kinds)).reshape(len(texts), len(kinds))
        bundles = count.astype(np.float32) @ vectors
        norms = np.linalg.norm(bundles, axis=1)
        cos = bundles @ self.prototypes.T.astype(np.float32) / np.maximum(norms, 1e-9)[:, None]
        best = cos.argmax(axis=1)
        for i in np.flatnonzero(sizes):
            langs[i], scores[i] = self.languages[best[i]], min(1.0, max(0.0, float(cos[i, best[i]])))
        return langs, scores


def train(docs: DataFrame, text_col: str = "text", lang_col: str = "lang") -> Profiles:
    """Prototypes of all rows with a language: trigrams are counted by language in Spark, at most languages x ALPHABET^3 rows.

    What comes to the driver is one vector of DIMS numbers per language. Rows without a language or text take no part.
    """
    rows = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(lang_col).cast("string").alias("k"), F.col(text_col).cast("string").alias("t"))

    def bundle(batches):
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            for part in cuts_of(batch, 1):
                by: dict[str, list] = {}
                for lang, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    by.setdefault(lang, []).append(trigrams(text))
                for lang, codes in by.items():
                    total.setdefault(lang, np.zeros(ALPHABET**3, np.int64))
                    total[lang] += np.bincount(np.concatenate(codes), minlength=ALPHABET**3)
        letters = letter_vectors()
        for lang, count in total.items():
            sums = np.zeros(DIMS)
            some = np.flatnonzero(count)
            for at in range(0, len(some), 4096):
                sums += count[some[at : at + 4096]] @ trigram_vectors(some[at : at + 4096], letters).astype(np.float64)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * DIMS), pa.array(range(DIMS), pa.int32()), pa.array(sums.astype(np.int64))], names=["lang", "dim", "x"])

    sums = rows.mapInArrow(bundle, "lang string, dim int, x long").groupBy("lang", "dim").agg(F.sum("x").alias("x"))
    vectors = sums.groupBy("lang").agg(F.transform(F.array_sort(F.collect_list(F.struct("dim", "x"))), lambda e: e["x"]).alias("x")).orderBy("lang").collect()
    proto = np.array([r["x"] for r in vectors], dtype=float).reshape(len(vectors), DIMS)
    size = np.linalg.norm(proto, axis=1, keepdims=True)
    return Profiles([r["lang"] for r in vectors], proto / np.maximum(size, 1e-9))


def held_out(id_col: str):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def identify(docs: DataFrame, profiles: Profiles, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, lang_pred, score. Texts that are null or have no letter are `und` with score 0.

    Of languages that are equally near the first in order of their names is taken. Rows that repeat an id and null ids are predicted each for itself;
    an empty table gives no rows, and without profiles every text is `und`.
    """

    def rows(keys: list, texts: list) -> dict:
        langs, scores = profiles.predict(texts)
        return {"k": keys, "lang_pred": langs, "score": scores}

    return kernel(docs, rows, f"k {docs.schema[id_col].dataType.simpleString()}, lang_pred string, score double", id_col, text_col).withColumnRenamed("k", id_col)


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = identify(docs, train(docs.where(~held_out("doc_id"))))
    return found.select("doc_id", held_out("doc_id").alias("held_out"), "lang_pred", "score")
