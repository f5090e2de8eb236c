"""Language identification with hyperdimensional profiles.

Each letter code has a random +-1 vector. An n-gram binds the letters' vectors, each permuted (rotated)
by its place, by elementwise product; a text bundles (adds) the vectors of its n-grams; a language's
prototype bundles all its training texts. A text gets the language whose prototype has the largest cosine.

Bundling is linear, so training needs only n-gram counts per language: workers count, Spark adds up, one task a
language turns its cells (alphabet^3 at most) into a prototype, and the driver gathers the prototypes (8 kB a language).
Texts are compared by their full vectors.

Edge cases: text null, empty or without a letter: ``und`` with score 0; no training rows: ``und`` for all;
languages tie: the alphabetically first; equal texts always get equal answers; a training row needs a
non-null text and language; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from formharvest.llm._io import ship
from formharvest.llm._text import slices

DIM = 1024
CODES = 64  # 0 is the word gap, 1-26 a-z, the rest by code point
#: No letter stands at or beyond this code point.
LETTERS = 0x40000
SEED = 20_240_611
#: Sharpness of the score's softmax over cosines.
SHARPNESS = 12.0
#: The pipeline's filter: a text of at least ENOUGH n-grams is in none of the languages if all its cosines are under FLOOR.
#: (A vector unlike all prototypes has cosines of about 1 / sqrt(DIM) = 0.03; of 10,000 texts in the learnt languages, those
#: of more than 200 n-grams have 0.25 and more.)
FLOOR, ENOUGH = 0.08, 200
#: Languages whose counts a worker holds at once (2 MB each).
HELD = 16

_CACHE: dict[str, np.ndarray] = {}


def _letter_codes() -> np.ndarray:
    """Code of each code point below LETTERS after case folding (0: not a letter)."""
    if "codes" not in _CACHE:
        table = np.zeros(LETTERS + 1, np.uint8)  # the last entry: all beyond, no letters
        for point in range(LETTERS):
            c = chr(point)
            if c.isalpha():
                low = c.lower()[0]
                table[point] = ord(low) - 96 if "a" <= low <= "z" else 27 + ord(low) % (CODES - 27)
        _CACHE["codes"] = table
    return _CACHE["codes"]


def letter_vectors() -> tuple[np.ndarray, np.ndarray]:
    """+-1 vectors (int8) of all letter pairs, rotate(L[a], 2) * rotate(L[b], 1), and of the letters L."""
    if "pairs" not in _CACHE:
        rng = np.random.default_rng(SEED)
        letters = rng.integers(0, 2, (CODES, DIM), dtype=np.int8) * 2 - 1
        second, first = np.roll(letters, 1, axis=1), np.roll(letters, 2, axis=1)
        _CACHE["letters"] = letters
        _CACHE["pairs"] = (first[:, None, :] * second[None, :, :]).reshape(CODES * CODES, DIM)
    return _CACHE["pairs"], _CACHE["letters"]


def ngram_vectors(grams: np.ndarray) -> np.ndarray:
    """Bound vectors of trigrams: rotate(L[a], 2) * rotate(L[b], 1) * L[c]."""
    pairs, letters = letter_vectors()
    return pairs[grams // CODES] * letters[grams % CODES]


def ngram_counts(texts: list[str | None]) -> list[tuple[np.ndarray, np.ndarray]]:
    """(trigram ids, counts) of each text; runs of other characters are one gap, and a text starts and ends with one."""
    points = np.frombuffer("\0".join(["", *((t or "") for t in texts), ""]).encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = _letter_codes()[np.minimum(points, LETTERS)]
    keep = np.concatenate(([True], (codes[1:] != 0) | (codes[:-1] != 0)))
    ends = np.cumsum([0] + [len(t or "") + 1 for t in texts])  # the separators' places; a gap beside one is the same gap
    place = np.cumsum(keep) - 1
    ids = codes[keep].astype(np.int32)
    grams = (ids[:-2] * CODES + ids[1:-1]) * CODES + ids[2:] if len(ids) > 2 else np.zeros(0, np.int32)
    out = []
    for a, b in zip(place[ends[:-1]].tolist(), place[ends[1:]].tolist(), strict=True):
        own = grams[a : max(a, b - 1)]
        if not ids[a : b + 1].any():
            own = own[:0]
        out.append(np.unique(own, return_counts=True))
    return out


def bundle(grams: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Sum of n-gram vectors; in blocks, so that memory is bounded."""
    total = np.zeros(DIM, np.float64)
    for i in range(0, len(grams), 2048):
        total += counts[i : i + 2048].astype(np.float32) @ ngram_vectors(grams[i : i + 2048]).astype(np.float32)
    return total


def fit(docs: DataFrame, where: Column | None = None) -> tuple[list[str], np.ndarray]:
    """Languages and their unit prototypes from the rows with text and lang (and ``where``)."""
    ship(docs.sparkSession)
    rows = docs.filter(F.col("text").isNotNull() & F.col("lang").isNotNull())
    rows = (rows.filter(where) if where is not None else rows).select(F.col("lang").cast("string"), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}

        def out(lang: str) -> pa.RecordBatch:
            cells = sums.pop(lang)
            grams = np.flatnonzero(cells)
            return pa.RecordBatch.from_arrays([pa.array([lang] * len(grams)), pa.array(grams.astype(np.int32)), pa.array(cells[grams])], ["lang", "gram", "n"])

        for batch in batches:
            for part in slices(batch):
                for lang, (grams, counts) in zip(part.column(0).to_pylist(), ngram_counts(part.column(1).to_pylist()), strict=True):
                    if lang not in sums:
                        if len(sums) >= HELD:  # bounded memory: pass on what is there
                            yield out(next(iter(sums)))
                        sums[lang] = np.zeros(CODES**3, np.int64)
                    sums[lang][grams] += counts
        for lang in list(sums):
            yield out(lang)

    def prototype(table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("gram").to_numpy())
        n = table.column("n").to_numpy()[order].astype(np.float64)
        total = bundle(table.column("gram").to_numpy()[order].astype(np.int64), n / n.sum())
        return pa.table({"lang": table.column("lang").slice(0, 1), "prototype": pa.array([total / (np.linalg.norm(total) or 1)], pa.list_(pa.float64()))})

    cells = rows.mapInArrow(run, "lang string, gram int, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    found = sorted(cells.groupBy("lang").applyInArrow(prototype, "lang string, prototype array<double>").collect(), key=lambda r: r["lang"])
    return [r["lang"] for r in found], np.asarray([r["prototype"] for r in found]).reshape(-1, DIM)


def judge(texts: list[str | None], model: tuple[list[str], np.ndarray]) -> list[tuple[str, float, float, int]]:
    """(language, score, cosine, n-grams) of each text."""
    langs, prototypes = model
    out = []
    for grams, counts in ngram_counts(texts):
        if not len(grams) or not langs:
            out.append(("und", 0.0, 0.0, int(counts.sum())))
            continue
        own = bundle(grams, counts)
        cos = prototypes @ own / (np.linalg.norm(own) or 1)
        best = int(np.argmax(cos))
        share = np.exp(SHARPNESS * (cos - cos[best]))
        out.append((langs[best], float(1 / share.sum()), float(cos[best]), int(counts.sum())))
    return out


def classify(texts: list[str | None], model: tuple[list[str], np.ndarray]) -> list[tuple[str, float, float]]:
    """(language, score, cosine) of each text."""
    return [x[:3] for x in judge(texts, model)]


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray]) -> DataFrame:
    """doc_id, lang_pred, score (softmax of the cosines), cosine of each row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                found = classify(part.column(1).to_pylist(), model)
                columns = [pa.array(x, t) for x, t in zip(zip(*found, strict=True), (pa.string(), pa.float64(), pa.float64()), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), *columns], ["doc_id", "lang_pred", "score", "cosine"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double, cosine double")


def reject_unidentified(docs: DataFrame, floor: float = FLOOR, enough: int = ENOUGH) -> DataFrame:
    """The pipeline's filter: rows in one of the learnt languages stay, with all their columns.

    A document is clean until shown otherwise. Two kinds go: those without a letter (null and empty ones too), and
    those of at least ``enough`` n-grams whose best cosine is under ``floor`` - long enough to judge, and like none
    of the languages (encoded data, a script or language that no labelled row has). Shorter texts stay
    whatever their cosine. The profiles are learnt from the rows' own non-null ``lang``; where there is none,
    all rows with a letter stay.
    """
    model = fit(docs)

    def keeps(lang: str, score: float, cosine: float, grams: int) -> bool:
        return grams > 0 and (not model[0] or grams < enough or cosine >= floor)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.schema.names.index("text")
            for part in slices(batch):
                yield part.filter(pa.array([keeps(*x) for x in judge(part.column(at).to_pylist(), model)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
