"""Quality classifier: nearest-neighbour voting in a latent-semantic space.

A text is a sparse vector of hashed character n-grams, word shapes and surface counts (log-scaled, weighted
by inverse document frequency among the labelled texts). A truncated singular value decomposition of the
labelled vectors gives the latent space. The labelled latent vectors - at most ``MAX_LABELLED`` of them, of texts of at most
``MAX_CHARS`` characters together, those with the smallest hash of their id, documented bounds - are broadcast; workers compute all cosines of
a block of documents with all of them as one matrix product and let the ``k`` nearest vote with their
similarity as weight. Every document is compared with every labelled vector: the voting is exact.

Edge cases: null and empty texts are a vector of their surface counts alone and are scored like any other;
without labelled rows every score is 0.5; equal texts have equal scores, whatever stands beside them in a block: all
products are of whole numbers small enough that every order of summing gives the same; ties among neighbours go to
the smaller position in the labelled list (by id); a null label or text isn't learnt from; of rows that share an id one
text (the least) is learnt from; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from formharvest.llm._io import ship, stage, temporary
from formharvest.llm._text import slices

BITS = 12
BUCKETS = 1 << BITS
CELLS = BUCKETS + 4096
SURFACE = 14
#: Bound on the labelled texts that are learnt from.
MAX_LABELLED = 4_000
#: Bound on the characters of all of them together.
MAX_CHARS = 32_000_000
RANK = 96
NEIGHBOURS = 25
#: Bits of the whole numbers that stand for cells, the projection's entries and vectors.
CELL_BITS, MAP_BITS, VECTOR_BITS = 16, 20, 15
#: Vote weight: max(0, cosine) to this power.
POWER = 8

_CLASS: dict[str, np.ndarray] = {}


def _classes() -> np.ndarray:
    """Character class of each code point under 65536: 0 blank, 1 lower, 2 upper, 3 digit, 4 line feed, 5 other letter, 6+ punctuation by code."""
    if "table" not in _CLASS:
        table = np.empty(65536, np.uint8)
        for point in range(65536):
            c = chr(point)
            if c == "\n":
                table[point] = 4
            elif c.isspace():
                table[point] = 0
            elif c.isdigit():
                table[point] = 3
            elif c.isalpha():
                table[point] = 2 if c.isupper() else 1 if c.islower() else 5
            else:
                table[point] = 6 + point % 58
        _CLASS["table"] = table
    return _CLASS["table"]


def dense_rows(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Unit rows of log-scaled counts (hashed character trigrams, then pairs of character classes), and class counts."""
    whole = "\n".join([(t or "") for t in texts] + [""])
    points = np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), np.uint32)
    kinds = _classes()[np.minimum(points, 65535)]
    pairs = kinds[:-1].astype(np.int16) * 64 + kinds[1:]
    grams = points[:-2] * np.uint32(0x9E3779B1) + points[1:-1] * np.uint32(0x85EBCA77) + points[2:] * np.uint32(0xC2B2AE3D)
    grams ^= grams >> np.uint32(15)
    grams *= np.uint32(0x2C1B3C6D)
    grams >>= np.uint32(32 - BITS)
    out = np.zeros((len(texts), CELLS), np.float32)
    classes = np.zeros((len(texts), 64), np.int64)
    at = 0
    for i, t in enumerate(texts):
        n = len(t or "")
        if n > 2:
            out[i, :BUCKETS] = np.bincount(grams[at : at + n - 2], minlength=BUCKETS)
        if n > 1:
            out[i, BUCKETS:] = np.bincount(pairs[at : at + n - 1], minlength=4096)
        classes[i] = np.bincount(kinds[at : at + n], minlength=64)
        at += n + 1
    there = out > 0
    np.log(out, out=out, where=there)
    out[there] += 1
    out /= np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)
    return out, classes


def surface(texts: list[str | None], classes: np.ndarray) -> np.ndarray:
    """Counts on the surface of each text, squashed to comparable size."""
    out = np.zeros((len(texts), SURFACE))
    for i, t in enumerate(texts):
        t = t or ""
        words, lines, kinds = t.split(), t.split("\n"), classes[i]
        n, w = max(1, len(t)), max(1, len(words))
        out[i] = [
            np.log1p(len(t)) / 10, np.log1p(len(words)) / 8, len(t) / w / 12, kinds[1] / n, kinds[2] / n * 4, kinds[3] / n * 4, kinds[5] / n, kinds[6:].sum() / n * 4,
            np.log1p(len(lines)) / 5, len(set(lines)) / len(lines), len(set(words)) / w, kinds[0] / n, (len(words) < 20) * 0.5, (len(words) < 5) * 1.0,
        ]
    return out


@dataclass(frozen=True)
class Model:
    projection: np.ndarray  # features -> latent, with the idf weights; whole numbers, unit to one
    centre: np.ndarray
    scale: np.ndarray
    unit: float
    vectors: np.ndarray  # unit latent vectors of the labelled texts, times 2^VECTOR_BITS
    labels: np.ndarray
    prior: float

    def latent(self, texts: list[str | None]) -> np.ndarray:
        """Unit vectors times 2^VECTOR_BITS, as whole numbers in doubles.

        Rows of cells are at most 1 long, so a sum of products stays under 2^(CELL_BITS + MAP_BITS) times the
        longest column, far from 2^53: it is exact in any order of summing.
        """
        cells, classes = dense_rows(texts)
        own = np.hstack([np.rint(cells * float(1 << CELL_BITS)).astype(np.float64) @ self.projection, np.rint((surface(texts, classes) - self.centre) * self.scale * self.unit)])
        length = np.sqrt(np.asarray([(row * row).sum() for row in own]))[:, None]
        return np.rint(own / np.maximum(length, 1e-9) * (1 << VECTOR_BITS))

    def scores(self, texts: list[str | None], k: int = NEIGHBOURS, block: int = 128) -> np.ndarray:
        if not len(self.labels):
            return np.full(len(texts), 0.5)
        out = np.empty(len(texts))
        n, last = min(k, len(self.labels)), len(self.labels)
        for i in range(0, len(texts), block):
            near = self.latent(texts[i : i + block]) @ self.vectors.T  # whole numbers under 2^31
            order = near * last + (last - 1 - np.arange(last))  # one number for cosine and place: no ties are left
            best = np.argpartition(-order, n - 1, axis=1)[:, :n] if n < last else np.tile(np.arange(n), (len(near), 1))
            best = np.take_along_axis(best, np.argsort(-np.take_along_axis(order, best, axis=1), axis=1), axis=1)
            weight = np.maximum(np.take_along_axis(near, best, axis=1) / float(1 << 2 * VECTOR_BITS), 0) ** POWER
            vote = (weight * self.labels[best]).sum(axis=1)
            out[i : i + block] = (vote + 0.02 * self.prior) / (weight.sum(axis=1) + 0.02)
        return out


def labelled_sample(docs: DataFrame, labels: DataFrame, target: str, where: Column | None = None, bound: int = MAX_LABELLED, chars: int = MAX_CHARS) -> list[tuple[str | None, int]]:
    """(text, label) of at most ``bound`` labelled documents of at most ``chars`` characters: those whose ids hash lowest.

    The ids are chosen from the label table alone (a top-k), then broadcast to the documents; of rows that share an
    id, however many, one text (the least) is taken. In order of the hashes, a text that the bound on characters has no
    room for is passed over whole.
    """
    own = labels.filter(F.col(target).isNotNull() & F.col("doc_id").isNotNull())
    own = (own.filter(where) if where is not None else own).groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.max(F.col(target).cast("int")).alias("_label"))
    chosen = own.orderBy(F.xxhash64("_id"), "_id").limit(bound)
    texts = docs.filter(F.col("text").isNotNull()).select(F.col("doc_id").cast("long").alias("_id"), "text").join(F.broadcast(chosen), "_id").groupBy("_id", "_label").agg(F.min("text").alias("text"))
    with temporary(docs.sparkSession):
        texts = stage(texts, "labelled")
        room, fitting = chars, []
        for r in texts.select("_id", F.length("text").alias("size")).orderBy(F.xxhash64("_id"), "_id").collect():  # at most ``bound`` numbers
            if r["size"] <= room:
                room -= r["size"]
                fitting.append((r["_id"],))
        rows = texts.join(F.broadcast(docs.sparkSession.createDataFrame(fitting, "_id long")), "_id").collect()
    return [(r["text"], r["_label"]) for r in sorted(rows, key=lambda r: r["_id"])]


def fit(sample: list[tuple[str | None, int]], rank: int = RANK, seed: int = 7) -> Model:
    """Latent space and labelled vectors of a bounded sample, on the driver."""
    texts, labels = [t for t, _ in sample], np.asarray([y for _, y in sample], float)
    if not len(labels):
        return Model(np.zeros((CELLS, 1), np.float32), np.zeros(SURFACE), np.ones(SURFACE), 1.0, np.zeros((0, 1)), labels, 0.5)
    matrix = np.empty((len(texts), CELLS), np.float32)
    counts = np.empty((len(texts), SURFACE))
    for i in range(0, len(texts), 128):
        matrix[i : i + 128], classes = dense_rows(texts[i : i + 128])
        counts[i : i + 128] = surface(texts[i : i + 128], classes)
    idf = np.log((1 + len(texts)) / (1 + (matrix > 0).sum(axis=0))).astype(np.float32)
    matrix *= idf
    basis = np.random.default_rng(seed).standard_normal((CELLS, min(rank, len(texts)))).astype(np.float32)
    for _ in range(3):
        q, _r = np.linalg.qr(matrix @ basis)
        basis = matrix.T @ q
    _, strength, right = np.linalg.svd(basis.T, full_matrices=False)
    projection = right.T * idf[:, None] * (2 * (strength[0] / np.maximum(strength, 1e-9)) ** 0.5)
    unit = (1 << MAP_BITS) / max(1e-9, np.abs(projection).max())
    projection = np.rint(projection * unit).astype(np.float64)
    unit *= 1 << CELL_BITS
    spread = counts.std(axis=0)
    centre, scale = counts.mean(axis=0), np.where(spread < 1e-6, 0, 0.6 / np.maximum(spread, 1e-3))
    model = Model(projection, centre, scale, unit, np.zeros((0, 1)), np.zeros(0), 0.5)
    vectors = np.vstack([model.latent(texts[i : i + 128]) for i in range(0, len(texts), 128)])
    return Model(projection, centre, scale, unit, vectors, labels, float(labels.mean()))


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score of label 1 and predicted label of every row."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded: buckets x rank and max_labelled x rank

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                score = shared.value.scores(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], ["doc_id", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double, predicted int")
