"""Language identification by hyperdimensional profiles.

Every letter has a random vector of +1 and -1, drawn from its code point. The vector of a trigram is
the elementwise product (binding) of its letters' vectors, the first rotated by two places and the
second by one, so that the order counts. A text is the sum (bundle) of its trigrams' vectors, a
language the sum of its texts, and a text's language is that of the prototype with the largest
cosine.

Texts are lower-cased; whatever isn't a letter is a blank, runs of blanks are one, and a text has a
blank at either end. Trigrams of many texts are counted together: a matrix of counts, texts by
distinct trigrams, times the matrix of trigram vectors, in blocks of bounded size. All sums are whole
numbers, so results don't depend on the order of work.

The driver holds one vector for each language; how many there may be is checked (``MAX_LANGUAGES``).
Prototypes are learned from every labelled row, without a sample.

Defined cases: a null text, or one without a letter, is ``und`` with score 0. Rows with null ``lang``
teach nothing. A null ``doc_id`` is neither held out nor learned from. With nothing to learn from,
every text is ``und``. Equal cosines go to the language first in byte order. Texts of any length are
worked off in slices. Extra columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.llm.arrow_rows import pieces
from subspace.runtime import ship

DIMENSIONS = 1024
MAX_LANGUAGES = 4096
SLICE_CHARS = 1 << 20
BLOCK_TRIGRAMS = 4096
CODES = 0x110000
BLANK = 32
UNKNOWN = "und"


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    """For each code point itself if it's a letter, else a blank."""
    table = np.full(CODES, BLANK, np.uint32)
    for start in range(0, CODES, 4096):
        for code in range(start, start + 4096):
            if chr(code).isalpha():
                table[code] = code
    return table


@lru_cache(maxsize=65536)
def letter_vector(code: int, dimensions: int) -> np.ndarray:
    """The letter's random vector, the same on every machine."""
    bits = np.random.Philox(key=[code, dimensions]).random_raw(dimensions // 64)
    return (np.unpackbits(np.ascontiguousarray(bits).view(np.uint8), count=dimensions).astype(np.int8) << 1) - 1


def trigram_vectors(trigrams: np.ndarray, dimensions: int) -> np.ndarray:
    """One row for each row (first, second, third code point)."""
    codes, places = np.unique(trigrams, return_inverse=True)
    letters = np.stack([letter_vector(int(c), dimensions) for c in codes])
    places = places.reshape(trigrams.shape)
    return np.roll(letters, 2, axis=1)[places[:, 0]] * np.roll(letters, 1, axis=1)[places[:, 1]] * letters[places[:, 2]]


def _blanks_joined(codes: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """Mask without the second and later blanks of a run within a text."""
    keep = np.ones(codes.size, bool)
    keep[1:] = (codes[1:] != BLANK) | (codes[:-1] != BLANK) | (owner[1:] != owner[:-1])
    return keep


def _add(bundles: np.ndarray, codes: np.ndarray, owner: np.ndarray) -> None:
    """Add the trigrams of the texts in ``codes`` to their rows of ``bundles``."""
    keep = _blanks_joined(codes, owner)
    codes, owner = codes[keep], owner[keep]
    if codes.size < 3:
        return
    here = owner[2:] == owner[:-2]
    present = np.flatnonzero(np.bincount(codes, minlength=CODES))
    number = np.zeros(CODES, np.int64)
    number[present] = np.arange(present.size)
    dense, size = number[codes], present.size
    keys = ((dense[:-2] * size + dense[1:-1]) * size + dense[2:])[here]
    texts = owner[2:][here].astype(np.int64)
    if not keys.size:
        return
    if size**3 <= 1 << 22:
        distinct = np.flatnonzero(np.bincount(keys, minlength=size**3))
        place = np.zeros(size**3, np.int64)
        place[distinct] = np.arange(distinct.size)
        column = place[keys]
    else:
        distinct, column = np.unique(keys, return_inverse=True)
    spelled = present[np.stack([distinct // (size * size), distinct // size % size, distinct % size], axis=1)]
    for start in range(0, distinct.size, BLOCK_TRIGRAMS):
        width = min(BLOCK_TRIGRAMS, distinct.size - start)
        chosen = (column >= start) & (column < start + width) if distinct.size > BLOCK_TRIGRAMS else slice(None)
        counts = np.bincount(texts[chosen] * width + column[chosen] - start, minlength=bundles.shape[0] * width)
        counts = counts.reshape(-1, width).astype(np.float32)
        bundles += counts @ trigram_vectors(spelled[start : start + width], bundles.shape[1]).astype(np.float32)


def bundle_texts(texts: list[str | None], dimensions: int = DIMENSIONS) -> np.ndarray:
    """One vector for each text; a zero vector for those without a letter."""
    table = _letters()
    bundles = np.zeros((len(texts), dimensions))
    short, at = [], []
    for i, text in enumerate(texts):
        lowered = (text or "").lower()
        if len(lowered) < SLICE_CHARS:
            short.append(f" {lowered} ")
            at.append(i)
            continue
        carry = np.array([BLANK], np.uint32)
        for start in range(0, len(lowered), SLICE_CHARS):
            part = table[np.frombuffer(lowered[start : start + SLICE_CHARS].encode("utf-32-le", "surrogatepass"), "<u4")]
            codes = np.r_[carry, part, [BLANK] if start + SLICE_CHARS >= len(lowered) else []].astype(np.uint32)
            codes = codes[_blanks_joined(codes, np.zeros(codes.size))]
            _add(bundles[i : i + 1], codes, np.zeros(codes.size, np.int32))
            carry = codes[-2:]
    if short:
        codes = table[np.frombuffer("".join(short).encode("utf-32-le", "surrogatepass"), "<u4")]
        _add(bundles, codes, np.repeat(np.array(at, np.int32), list(map(len, short))))
    return bundles


def learn(labelled: DataFrame, *, dimensions: int = DIMENSIONS) -> tuple[list[str], np.ndarray]:
    """Languages in byte order and their prototypes, from all rows of ``lang, text`` with a language."""
    ship(labelled.sparkSession)
    rows = labelled.where("lang is not null and text is not null").select("lang", "text")
    found = [r[0] for r in rows.select("lang").distinct().limit(MAX_LANGUAGES + 1).collect()]
    if len(found) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    languages = sorted(found, key=str.encode)
    number = {x: i for i, x in enumerate(languages)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros((len(number), dimensions))
        for batch in batches:
            for part in pieces(batch, "text", 1 << 20):
                owner = np.array([number[x] for x in part.column(0).to_pylist()])
                bundles = bundle_texts(part.column(1).to_pylist(), dimensions)
                for i in np.unique(owner):
                    sums[i] += bundles[owner == i].sum(axis=0)
        used = np.flatnonzero(sums.any(axis=1))
        if used.size:
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(used, dimensions)), pa.array(np.tile(np.arange(dimensions), used.size)), pa.array(sums[used].ravel())], names=["language", "at", "value"])

    summed = rows.mapInArrow(run, "language long, at long, value double").groupBy("language", "at").agg(F.sum("value").alias("value"))
    prototypes = np.zeros((len(languages), dimensions))
    for row in summed.collect():  # languages times dimensions, checked above
        prototypes[row["language"], row["at"]] = row["value"]
    return languages, prototypes


def chance_score(languages: int, dimensions: int = DIMENSIONS, chance: float = 1e-6) -> float:
    """What the best cosine of letters that are like no language reaches with about this chance: with each
    prototype it's spread around 0 as 1 / sqrt(dimensions)."""
    return NormalDist().inv_cdf(1 - chance / max(1, languages)) / dimensions**0.5


class Classifier:
    def __init__(self, languages: list[str], prototypes: np.ndarray):
        norms = np.linalg.norm(prototypes, axis=1, keepdims=True) if len(languages) else np.zeros((0, 1))
        self.languages = languages
        self.unit = np.divide(prototypes, norms, out=np.zeros_like(prototypes), where=norms > 0)

    def of(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """Language and score of each text."""
        bundles = bundle_texts(texts, self.unit.shape[1])
        lengths = np.linalg.norm(bundles, axis=1)
        if not self.languages:
            return [UNKNOWN] * len(texts), [0.0] * len(texts)
        cosines = np.divide(bundles @ self.unit.T, lengths[:, None], out=np.zeros((len(bundles), len(self.unit))), where=lengths[:, None] > 0)
        cosines = np.round(cosines, 6)
        best = cosines.argmax(axis=1)
        scores = np.where(lengths > 0, np.clip(cosines[np.arange(len(best)), best], 0, 1), 0.0)
        return [self.languages[b] if n > 0 else UNKNOWN for b, n in zip(best, lengths, strict=True)], scores.tolist()


def predict(docs: DataFrame, languages: list[str], prototypes: np.ndarray) -> DataFrame:
    """``doc_id, held_out, lang_pred, score`` for every row of ``doc_id, held_out, text``."""
    ship(docs.sparkSession)
    own = Classifier(languages, prototypes)
    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("lang_pred", pa.string()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in pieces(batch, "text", 1 << 20):
                names, scores = own.of(part.column(2).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(names, pa.string()), pa.array(scores, pa.float64())], schema=schema)

    return docs.select("doc_id", "held_out", "text").mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_texts(docs: DataFrame, languages: list[str], prototypes: np.ndarray, *, long_text: int, least_score: float) -> DataFrame:
    """The rows of ``docs``, all columns, but those whose text is ``und`` or has at least ``long_text``
    characters and a score below ``least_score``."""
    ship(docs.sparkSession)
    own = Classifier(languages, prototypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in pieces(batch, "text", 1 << 20):
                texts = part.column(part.schema.get_field_index("text")).to_pylist()
                names, scores = own.of(texts)
                stays = [n != UNKNOWN and (s >= least_score or len(t) < long_text) for n, s, t in zip(names, scores, texts, strict=True)]
                yield part.filter(pa.array(stays, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def with_split(docs: DataFrame) -> DataFrame:
    """``doc_id, text, lang`` and ``held_out``, the third of the ids that nothing is learned from."""
    remainder = F.crc32(F.col("doc_id").cast("string")) % 3
    return docs.select("doc_id", "text", "lang", F.coalesce(remainder == 1, F.lit(False)).alias("held_out"))


def identify(docs: DataFrame) -> DataFrame:
    """Learn from the documents that aren't held out, predict all of them."""
    split = with_split(docs)
    languages, prototypes = learn(split.where("doc_id is not null and not held_out"))
    return predict(split, languages, prototypes)


def op2_hyper_lang(spark, sf_dir: str) -> DataFrame:
    """Language of every document of ``documents``."""
    return identify(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang"))
