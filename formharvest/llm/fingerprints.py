"""Document fingerprints as invertible Bloom lookup sketches of paragraph digests.

A text is cut into paragraph units (lines, long lines at sentence ends); the distinct unit digests go into
the cells of a small table (three cells each: count, sum of keys, sum of checks). Two sketches of one
size subtract cell by cell; peeling pure cells recovers exactly the digests that differ. If cells remain,
the sketches are compared anew at twice the size, until peeling succeeds - so likeness (shared units over
all units) is exact, while nearly equal versions need only a few cells.

A stored fingerprint has the least doubling of ``CELLS`` at which its own digests can be peeled. A sketch folds to
every smaller size (cells that meet are added), so it holds all sizes up to its own, and likeness needs the two
stored fingerprints alone (``stored_likeness``). Their length therefore grows with the number of units.
A slice's pairs are compared through tables that equal those foldings, all together in numpy.

Edge cases: null is the empty text, which has no units; two texts without units are alike (1.0), one
without and one with units are unlike (0.0); equal texts have equal fingerprints and likeness 1; rows with
equal ids follow each other in the order of their texts; a null id sorts below all others; a single row
is its own next document; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from formharvest.llm._io import ship
from formharvest.llm._text import mix64, slices

#: Least cells of a stored fingerprint, and cells of the first attempt at a comparison.
CELLS = 24
#: Cells of all tables that are peeled at one time.
TOGETHER = 3_000_000
HASHES = 3
#: A unit without a sentence end is cut after so many characters.
UNIT_CHARS = 160

_UNIT = re.compile(r"[^\n.!?;:|]+")
_U64 = np.uint64
_SALT = _U64(0xA0761D6478BD642F)


def units(text: str) -> np.ndarray:
    """Sorted distinct digests (uint64) of the text's paragraph units; none for a text without word characters outside cuts."""
    found = []
    for unit in _UNIT.findall(text):
        unit = unit.strip()
        if len(unit) > UNIT_CHARS:
            found += [xxhash.xxh3_64_intdigest(unit[i : i + UNIT_CHARS].encode("utf-8", "surrogatepass")) for i in range(0, len(unit), UNIT_CHARS)]
        elif unit:
            found.append(xxhash.xxh3_64_intdigest(unit.encode("utf-8", "surrogatepass")))
    return np.unique(np.asarray(found, _U64))


def _check(keys: np.ndarray) -> np.ndarray:
    return mix64(keys ^ _SALT)


def _cells(keys: np.ndarray, cells: int) -> list[np.ndarray]:
    """The cell of each key in each of the HASHES parts of a table."""
    part = cells // HASHES
    return [(mix64(keys + _U64(0x9E3779B97F4A7C15 * (j + 1) % 2**64)) % _U64(part)).astype(np.int64) + j * part for j in range(HASHES)]


class Tables:
    """``n`` sketches of ``cells`` cells each, side by side."""

    def __init__(self, n: int, cells: int) -> None:
        self.n, self.cells = n, cells
        self.count = np.zeros(n * cells, np.int64)
        self.keys = np.zeros(n * cells, _U64)
        self.checks = np.zeros(n * cells, _U64)

    def add(self, table: np.ndarray, keys: np.ndarray, sign: np.ndarray) -> None:
        """Adds (sign 1) or removes (-1) keys."""
        factor, check = sign.astype(np.int64).view(_U64), _check(keys)
        for own in _cells(keys, self.cells):
            at = table * self.cells + own
            np.add.at(self.count, at, sign)
            np.add.at(self.keys, at, keys * factor)
            np.add.at(self.checks, at, check * factor)

    @staticmethod
    def of(sets: list[np.ndarray], cells: int) -> Tables:
        """One sketch of each set."""
        tables = Tables(len(sets), cells)
        keys = np.concatenate([*sets, np.zeros(0, _U64)])
        tables.add(np.repeat(np.arange(len(sets)), [len(s) for s in sets]), keys, np.ones(len(keys), np.int64))
        return tables

    @staticmethod
    def read(stored: str) -> Tables:
        """The sketch of a stored fingerprint."""
        raw = np.frombuffer(base64.b64decode(stored.split(":", 1)[1]), np.uint8).reshape(-1, 20)
        part = lambda a, b, t: np.ascontiguousarray(raw[:, a:b]).view(t).ravel()
        tables = Tables(1, len(raw))
        tables.count, tables.keys, tables.checks = part(0, 4, "<i4").astype(np.int64), part(4, 12, "<u8").copy(), part(12, 20, "<u8").copy()
        return tables

    def stored(self) -> list[bytes]:
        """The cells of each table: count (4 bytes), key and check (8 each), little-endian."""
        rows = np.concatenate([self.count.astype("<i4").view(np.uint8).reshape(-1, 4), self.keys.view(np.uint8).reshape(-1, 8), self.checks.view(np.uint8).reshape(-1, 8)], axis=1)
        return [r.tobytes() for r in rows.reshape(self.n, -1)]

    def folded(self, cells: int) -> Tables:
        """The same sketches at a smaller size that divides this one's."""
        out = Tables(self.n, cells)
        meet = lambda x: x.reshape(self.n, HASHES, self.cells // cells, cells // HASHES).sum(axis=2, dtype=x.dtype).ravel()
        out.count, out.keys, out.checks = meet(self.count), meet(self.keys), meet(self.checks)
        return out

    def less(self, other: Tables) -> Tables:
        """Differences cell by cell of sketches of one size."""
        out = Tables(self.n, self.cells)
        out.count, out.keys, out.checks = self.count - other.count, self.keys - other.keys, self.checks - other.checks
        return out

    def peel(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Empties the tables as far as possible: (table of each recovered key, the keys, whether each table is now empty)."""
        recovered, found = [np.zeros(0, np.int64)], [np.zeros(0, _U64)]
        while True:
            at = np.flatnonzero(np.abs(self.count) == 1)
            sign = self.count[at]
            keys = self.keys[at] * sign.view(_U64)
            pure = _check(keys) == self.checks[at] * sign.view(_U64)
            at, sign, keys = at[pure], sign[pure], keys[pure]
            if not len(at):
                break
            table = at // self.cells
            order = np.lexsort((keys, table))
            first = np.ones(len(order), bool)
            first[1:] = (keys[order][1:] != keys[order][:-1]) | (table[order][1:] != table[order][:-1])
            own = order[first]
            recovered.append(table[own])
            found.append(keys[own])
            self.add(table[own], keys[own], -sign[own])
        dirty = (self.count != 0) | (self.keys != 0) | (self.checks != 0)
        empty = ~dirty.reshape(self.n, self.cells).any(axis=1)
        return np.concatenate(recovered), np.concatenate(found), empty


def differences(left: list[np.ndarray], right: list[np.ndarray], cells: int = CELLS) -> np.ndarray:
    """How many digests each pair of sets differs in, by subtracting and peeling, larger where that fails."""
    out = np.zeros(len(left), np.int64)
    todo = np.arange(len(left))
    while len(todo):
        done = []
        step = max(1, TOGETHER // cells)
        for i in range(0, len(todo), step):  # bounded memory at any size of table
            own = todo[i : i + step]
            tables = Tables.of([left[k] for k in own.tolist()], cells).less(Tables.of([right[k] for k in own.tolist()], cells))
            found, _, empty = tables.peel()
            out[own] = np.bincount(found, minlength=len(own))
            done.append(own[~empty])
        todo = np.concatenate(done)
        cells *= 2
    return out


def likeness(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    apart = differences(left, right)
    total = np.asarray([len(a) + len(b) for a, b in zip(left, right, strict=True)])
    return ratio(total, apart)


def ratio(total: np.ndarray, apart: np.ndarray) -> np.ndarray:
    """Shared units over all units, from the sum of both numbers of units and the number of those that differ."""
    shared = (total - apart) / 2
    return np.where(total == 0, 1.0, shared / np.maximum(shared + apart, 1))


def sketches(sets: list[np.ndarray], cells: int = CELLS) -> list[str]:
    """The stored form: number of units, then base64 of the cells of the least doubling of ``cells`` that can be peeled."""
    out = [""] * len(sets)
    numbers = np.asarray([len(s) for s in sets], np.int64)
    size = np.full(len(sets), cells, np.int64)
    while (small := size < numbers).any():  # fewer cells than digests can't be peeled
        size[small] *= 2
    todo = np.arange(len(sets))
    while len(todo):
        failed = []
        for own_cells in np.unique(size[todo]).tolist():
            alike = todo[size[todo] == own_cells]
            step = max(1, TOGETHER // own_cells)
            for i in range(0, len(alike), step):
                own = alike[i : i + step]
                tables = Tables.of([sets[k] for k in own.tolist()], own_cells)
                raw = tables.stored()
                *_, empty = tables.peel()
                for k, cell_bytes, whole in zip(own.tolist(), raw, empty.tolist(), strict=True):
                    if whole:
                        out[k] = f"{numbers[k]}:{base64.b64encode(cell_bytes).decode()}"
                failed.append(own[~empty])
        todo = np.concatenate(failed)
        size[todo] *= 2
    return out


def subtract(left: str, right: str) -> tuple[int, bool]:
    """Compares two stored fingerprints at the smaller one's size: (digests recovered, whether those are all)."""
    one, two = Tables.read(left), Tables.read(right)
    cells = min(one.cells, two.cells)
    found, _, empty = one.folded(cells).less(two.folded(cells)).peel()
    return len(found), bool(empty[0])


def stored_likeness(left: str, right: str) -> float:
    """Likeness of two texts from their stored fingerprints: by their difference, or where that is too large by both lists."""
    apart, whole = subtract(left, right)
    if not whole:
        apart = len(np.setxor1d(Tables.read(left).peel()[1], Tables.read(right).peel()[1]))
    total = sum(int(x.split(":", 1)[0]) for x in (left, right))
    return float(ratio(np.asarray(total), np.asarray(apart)))


def edit(text: str, following: str) -> str:
    """The text with its last third replaced by the start of the following one."""
    k = len(text) // 3
    return text[: len(text) - k] + following[:k]


def in_order(docs: DataFrame) -> DataFrame:
    """Rows dealt by ranges of doc_id, each range sorted in falling order and closed by a copy of the row that follows it.

    Ranges come from quantiles of the ids; only ids (one per range) reach the driver. Columns: doc_id,
    text, _bucket, _copy.
    """
    spark = docs.sparkSession
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("_key", F.coalesce("doc_id", F.lit(-(2**63)).cast("long")))
    parts = max(2, min(4096, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    found = keyed.agg(F.percentile_approx("_key", [i / parts for i in range(1, parts)], 100_000).alias("q")).collect()[0]["q"] or []
    bounds = sorted(set(found)) or [0]
    width = max(1, int(len(bounds) ** 0.5))
    groups = [bounds[i : i + width] for i in range(0, len(bounds), width)]
    longs = lambda xs: F.array(*[F.lit(x).cast("long") for x in xs])
    group = F.size(F.filter(longs([g[-1] for g in groups]), lambda b: b < F.col("_key")))
    inside = F.size(F.filter(F.element_at(F.array(*[longs(g) for g in groups], longs([])), group + 1), lambda b: b < F.col("_key")))
    dealt = keyed.withColumn("_group", group).withColumn("_bucket", F.col("_group") * width + inside).drop("_group")
    tops = sorted((r["_bucket"], r["top"]) for r in dealt.groupBy("_bucket").agg(F.max("_key").alias("top")).collect())
    halo = [(tops[i - 1][1], tops[i][0]) for i in range(len(tops))]  # the lowest range goes on with the highest row
    table = spark.createDataFrame(halo or [(0, -1)], "_key long, _to long")
    rows = dealt.join(F.broadcast(table), "_key", "left")
    own = F.struct(F.col("_bucket").cast("long").alias("_bucket"), F.lit(False).alias("_copy"))
    both = F.array(own, F.struct(F.col("_to").alias("_bucket"), F.lit(True).alias("_copy")))
    places = rows.select("doc_id", "text", "_key", F.explode(F.when(F.col("_to").isNull(), F.array(own)).otherwise(both)).alias("_at"))
    flat = places.select("doc_id", "text", "_key", "_at._bucket", "_at._copy")
    return flat.repartition(parts, "_bucket").sortWithinPartitions("_bucket", "_copy", F.desc("_key"), "text").drop("_key")


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def fingerprint_versions(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text, of its edited form, and their likeness; see ``SCHEMA``."""
    ship(docs.sparkSession)

    def answer(rows: list[tuple[int, str]]) -> pa.RecordBatch:
        """All but the last row, each with the row after it."""
        sets = [units(t) for _, t in rows]
        edited = [edit(t, rows[i + 1][1]) for i, (_, t) in enumerate(rows[:-1])]
        changed = [units(t) for t in edited]
        n = len(edited)
        near = likeness(sets[:-1] + sets[:-1], changed + sets[1:])
        columns = [
            pa.array([d for d, _ in rows[:-1]], pa.int64()),
            pa.array([len(t) for _, t in rows[:-1]], pa.int64()),
            pa.array([hashlib.sha256(t.encode("utf-8", "surrogatepass")).hexdigest() for t in edited], pa.string()),
            pa.array(sketches(sets[:-1]), pa.string()),
            pa.array(sketches(changed), pa.string()),
            pa.array(near[:n]),
            pa.array(near[n:]),
        ]
        return pa.RecordBatch.from_arrays(columns, [x.split()[0] for x in SCHEMA.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple[int, str]] = []
        bucket, closed = None, False
        for batch in batches:
            for part in slices(batch):
                for doc, text, at, copy in zip(*(part.column(i).to_pylist() for i in range(4)), strict=True):
                    if at != bucket:
                        bucket, closed, rows = at, False, []
                    if closed:  # further rows with the id of the copied one
                        continue
                    rows.append((doc, text))
                    closed = copy
                    if closed:
                        yield answer(rows)
                        rows = []
                if len(rows) > 1:
                    yield answer(rows)
                    rows = rows[-1:]

    return in_order(docs).mapInArrow(run, SCHEMA)
