"""Vector best-fit packing of tokenised documents into sequences.

Every piece is a vector (tokens, documents, attention cost = tokens squared) and so is what remains of a
sequence. A piece goes to the open sequence with the best score among those that satisfy *every*
constraint: the smallest weighted norm of what would remain (``rule="norm"``) or the largest weighted dot
product of piece and remainder (``rule="dot"``).

A piece's vector depends on its length alone, so the plan is made on the histogram of lengths - at most
``capacity`` cells, whatever the size of the corpus - on the driver: lengths in falling order, equal
sequences handled as one group with a count. The plan is a small list of rules "ranks a..b of length l go
to sequences c.., m per sequence, at offset o", which a broadcast join applies to all pieces. Ranks come
from a salted count (piece hash), so that no length, however frequent, meets in one task.

Edge cases: a null or empty text still has its closing id (one token); a document of more than
``capacity`` ids is cut so that all but its first piece are full; equal rows are packed separately; an
empty table gives an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from formharvest.llm._io import ship, stage

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
#: Rows of one length are ranked within this many salts (bounds the table of counts at SALTS x capacity).
SALTS = 256
#: The tokenizer's splitting pattern (fixed value of the public vocabulary).
SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

_ENCODERS: dict[str, object] = {}


def default_tokenizer() -> str:
    from formharvest import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Encoder:
    """Ids of the byte-level BPE file at ``path``.

    The file's merges are applied by the faster of two engines that give the same ids (held by a test);
    a text that the first can't take goes to the second, and so do all texts where the file's added tokens take
    blanks beside them or stand for words only.
    """

    def __init__(self, path: str) -> None:
        import tiktoken

        self.path = path
        with open(path, encoding="utf-8") as f:
            content = json.load(f)
        vocabulary, added = content["model"]["vocab"], content.get("added_tokens") or []
        #: Tokens that stand for their literal text wherever it comes up, as in the file's own engine.
        special = {t["content"]: t["id"] for t in added}
        plain = not any(t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"] for t in added)
        printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
        byte_of = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(printable))}
        ranks = {bytes(byte_of[c] for c in token): i for token, i in vocabulary.items() if all(c in byte_of for c in token)}
        for token in special:
            ranks.pop(token.encode(), None)
        self.fast = tiktoken.Encoding("byte_bpe", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens=special) if plain else None

    @cached_property
    def slow(self):
        """The reference engine, loaded when it is first needed."""
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def __call__(self, text: str) -> list[int]:
        if self.fast is None:
            return self.slow.encode(text, add_special_tokens=False).ids
        try:
            return self.fast.encode(text, allowed_special="all")
        except BaseException as error:  # the engine panics on a few extreme inputs
            if isinstance(error, (KeyboardInterrupt, SystemExit, MemoryError)):
                raise
            return self.slow.encode(text, add_special_tokens=False).ids


def encoder(path: str) -> Encoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def cuts(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of n ids: full ones, preceded by what is left over."""
    head = n % capacity
    starts = ([0] if head else []) + list(range(head, n, capacity))
    return [(s, (starts[i + 1] if i + 1 < len(starts) else n) - s) for i, s in enumerate(starts)]


def tokenize(docs: DataFrame, path: str | None = None, capacity: int = 1024, end_id: int = 2, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32 and, on request, the ids."""
    ship(docs.sparkSession)
    path = path or default_tokenizer()
    schema = PIECES + (", ids array<int>" if with_ids else "")
    names = [f.name for f in T._parse_datatype_string(schema).fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                out: list[list] = [[] for _ in names]
                for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    ids = np.asarray([*encode(text or ""), end_id], "<u4")
                    for k, (start, length) in enumerate(cuts(len(ids), capacity)):
                        own = ids[start : start + length]
                        row = [doc, k, start, length, zlib.crc32(own.tobytes())] + ([own.astype("<i4")] if with_ids else [])
                        for column, value in zip(out, row, strict=True):
                            column.append(value)
                types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types)], names)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, schema)


@dataclass(frozen=True)
class Limits:
    """What a sequence may hold: tokens, documents and attention cost (sum of squared piece lengths)."""

    tokens: int = 1024
    documents: int = 1024
    attention: int = 1024 * 1024

    def vector(self) -> np.ndarray:
        return np.asarray([self.tokens, self.documents, self.attention], np.int64)


#: Weights of tokens, documents and attention cost in the score, each as a share of its limit.
WEIGHTS = (1.0, 0.25, 0.25)


def plan(histogram: dict[int, int], limits: Limits, rule: str = "norm", weights: tuple[float, float, float] = WEIGHTS) -> list[tuple[int, int, int, int, int, int]]:
    """Best-fit plan for so many pieces of each length.

    Rows: (length, first rank, pieces, first sequence, pieces per sequence, offset in the sequence).
    """
    if rule not in ("norm", "dot"):
        raise ValueError(rule)
    full = limits.vector()
    scale = np.asarray(weights) / full.astype(float)
    left = np.zeros((0, 3), np.int64)  # remainder of each group of equal sequences
    first: list[int] = []
    count: list[int] = []
    out, opened = [], 0
    for length in sorted(histogram, reverse=True):
        item = np.asarray([length, 1, length * length], np.int64)
        if (item > full).any():
            raise ValueError(f"a piece of {length} tokens can't satisfy {limits}")
        todo, rank = histogram[length], 0
        while todo:
            fits = np.flatnonzero((left >= item).all(axis=1))
            if len(fits):
                if rule == "norm":
                    score = (((left[fits] - item) * scale) ** 2).sum(axis=1)
                    best = int(fits[np.argmin(score)])
                else:
                    score = (left[fits] * scale * (item * scale)).sum(axis=1)
                    best = int(fits[np.argmax(score)])
                start, there, rest = first[best], count[best], left[best]
                each = int((rest // item).min()) if rule == "norm" else 1
            else:
                best, rest, start = -1, full, opened
                each = int((full // item).min())
                there = -(-todo // each)
                opened += there
            offset = int(full[0] - rest[0])
            pieces = min(todo, each * there)
            used, partial = divmod(pieces, each)
            out.append((length, rank, pieces, start, each, offset))
            groups = [(start, used, rest - each * item)] if used else []
            if partial:
                groups.append((start + used, 1, rest - partial * item))
            if there > used + bool(partial):
                groups.append((start + used + bool(partial), there - used - bool(partial), rest))
            if best >= 0:
                left = np.delete(left, best, axis=0)
                del first[best], count[best]
            for at, n, remainder in groups:
                if remainder[0] > 0 and remainder[1] > 0:
                    left = np.vstack([left, remainder[None, :]])
                    first.append(at)
                    count.append(n)
            todo -= pieces
            rank += pieces
    return out


def pack(pieces: DataFrame, limits: Limits | None = None, rule: str = "norm", weights: tuple[float, float, float] = WEIGHTS) -> DataFrame:
    """Adds sequence_id and offset to a table with doc_id, piece and length (other columns stay)."""
    limits = limits or Limits()
    spark = pieces.sparkSession
    full = pieces.filter(F.col("length") == limits.tokens)
    rest = pieces.filter(F.col("length") != limits.tokens).withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(SALTS)).cast("int"))
    cells = rest.groupBy("length", "_salt").agg(F.count(F.lit(1)).alias("_n"))
    totals = {r["length"]: r["n"] for r in cells.groupBy("length").agg(F.sum("_n").alias("n")).collect()}  # at most ``tokens`` rows
    rules = plan(totals, limits, rule, weights)
    used = max([0, *(start + -(-n // each) for _, _, n, start, each, _ in rules)])
    before = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    bases = cells.select("length", "_salt", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    within = Window.partitionBy("length", "_salt").orderBy("doc_id", "piece")
    ranked = (
        rest.withColumn("_rank", F.row_number().over(within) - 1)
        .join(bases, ["length", "_salt"])
        .withColumn("_rank", F.col("_rank") + F.col("_base"))
    )
    table = spark.createDataFrame(rules or [(0, 0, 0, 0, 1, 0)], "length long, _from long, _n long, _first long, _each long, _at long")
    inside = (F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_from") + F.col("_n"))
    local = F.col("_rank") - F.col("_from")
    placed = (
        ranked.join(F.broadcast(table), (ranked["length"] == table["length"]) & inside)
        .drop(table["length"])
        .withColumn("sequence_id", F.expr("_first + (_rank - _from) div _each"))
        .withColumn("offset", F.col("_at") + F.pmod(local, F.col("_each")) * F.col("length"))
    )
    names = [*pieces.columns, "sequence_id", "offset"]
    alone = full.withColumn("sequence_id", F.lit(used) + F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long"))
    return placed.select(*names).unionByName(alone.select(*names))


def tokenize_and_pack(docs: DataFrame, path: str | None = None, limits: Limits | None = None, end_id: int = 2, rule: str = "norm") -> DataFrame:
    """Tokenises once (the pieces are written: ids stay out, only lengths and checksums are kept), then packs."""
    limits = limits or Limits()
    return pack(stage(tokenize(docs, path, limits.tokens, end_id), "pieces"), limits, rule)
