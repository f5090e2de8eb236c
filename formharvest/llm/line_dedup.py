"""Substring dedup by hashing lines, long lines in content-defined parts.

Units. A text is cut into lines; a line's words are its runs of letters and digits, case folded (blanks and
punctuation don't count). A line is cut further after every word whose number (a checksum of its letters) is
smaller than those of the ``RADIUS`` words before it and not larger than those of the ``RADIUS`` words after it, and
after ``LONGEST`` words. Those places depend on the words around them alone, so a passage is cut in the same way
wherever it stands, inside a line of other text too; only its two ends can lie within larger units.

Digests of all units are grouped; the occurrence of smallest rank - (doc_id, place) - stays, the others are
duplicates. A run of consecutive duplicates is extended at both ends, word by word, as far as the words beside the
first occurrences are the same too (up to ``NEAR`` words each way), runs that then touch are one passage, and
passages of at least ``min_words`` words are found, with their offsets (code points) in the original text.

Plan. Pass 1 counts digests (8 bytes a unit after a count within each slice) and marks those seen twice in a
bitmap of fixed size; a cell shared by chance costs rows in pass 2, never a result. Pass 2 cuts the texts again
and gives rows for marked units only; no table of all units is ever written. Digests that fill more than a
ten-thousandth of the rows are joined by broadcast (there are at most ten thousand), so no key is hot.

What the method can miss: a shared passage without one whole unit inside (about 1 in 100 of those of just
``min_words`` words), and ends of passages whose outer unit stands earlier beside other words.

Edge cases: null, empty and wordless texts have no units; repeated rows with one id are ranked by a digest of their
texts, rows equal in id and text count as one; a null id ranks last; other columns are ignored (``find``) or kept
(``remove``); an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from formharvest.llm._io import BROADCAST_IDS, in_ids, ship, stage
from formharvest.llm._text import _powers, mix64, slices

MIN_WORDS = 50
#: Words on either side that a cut is compared with.
RADIUS = 4
#: Words of a unit at most.
LONGEST = 16
#: Words on each side of a unit that are kept for extending a run; bits of each one's hash and of the characters from one
#: word's edge to the next (an extension ends before a longer step). So many go into one number.
NEAR, HASH_BITS, STEP_BITS = 16, 15, 7
HASHES, STEPS = 4, 8
#: Bits of the bitmap (16 MB).
BITS = 27
#: Bytes of text that are worked on at once.
SLICE = 1 << 18
#: A digest with more than one row in so many is joined by broadcast.
HEAVY = 10_000
#: No letter or digit stands at or beyond this code point.
POINTS = 0x40000
#: Fixed values of the words' checksum.
PLAIN, PLACED, MODULUS = 7919, 104_729, 65_521

_U64 = np.uint64
_CACHE: dict[str, np.ndarray] = {}


def _folds() -> np.ndarray:
    """Case fold of each code point (0: neither letter nor digit); folds to several characters are not made."""
    if "folds" not in _CACHE:
        table = np.zeros(POINTS + 1, np.uint32)
        for point in range(POINTS):
            c = chr(point)
            if c.isalnum():
                low = c.casefold()
                table[point] = ord(low) if len(low) == 1 else point
        _CACHE["folds"] = table
    return _CACHE["folds"]


class Units:
    """The units of several texts: arrays over words (hash, start, end, text) and over units (text, place, head, tail, digest)."""

    def __init__(self, texts: list[str | None]) -> None:
        own = [t or "" for t in texts]
        points = np.frombuffer("\0".join([*own, ""]).encode("utf-32-le", "surrogatepass"), np.uint32)
        folded = _folds()[np.minimum(points, POINTS)]
        edge = np.flatnonzero(np.diff(np.concatenate(([False], folded != 0, [False])).view(np.int8)))
        starts, ends = edge[::2], edge[1::2]
        heads = np.cumsum([0] + [len(t) + 1 for t in own])
        n = len(starts)
        up, down = _powers(max(len(points), n) + 1)
        run = np.zeros(len(points) + 1, _U64)
        np.cumsum(folded * up[: len(points)], out=run[1:])
        self.hashes = mix64((run[ends] - run[starts]) * down[starts] + (ends - starts).astype(_U64))
        word_text = np.searchsorted(heads, starts, "right") - 1
        head, tail = self._cut(folded.astype(np.int64), starts, ends, np.cumsum((points == 10) | (points == 0))[starts] if n else starts)
        run = np.zeros(n + 1, _U64)
        np.cumsum(self.hashes * up[:n], out=run[1:])
        self.digests = mix64((run[tail] - run[head]) * down[head] + (tail - head).astype(_U64))
        self.starts, self.ends = starts - heads[word_text], ends - heads[word_text]
        self.text = word_text[head]
        first_unit = np.searchsorted(self.text, np.arange(len(own)))
        first_word = np.searchsorted(word_text, np.arange(len(own)))
        self.place = np.arange(len(head)) - first_unit[self.text]
        self.word = head - first_word[self.text]
        self.head, self.tail, self.word_text = head, tail, word_text

    @staticmethod
    def _cut(folded: np.ndarray, starts: np.ndarray, ends: np.ndarray, line: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First word and last word + 1 of every unit."""
        plain = np.concatenate(([0], np.cumsum(folded)))
        placed = np.concatenate(([0], np.cumsum(folded * np.arange(1, len(folded) + 1))))
        total = plain[ends] - plain[starts]
        number = (total * PLAIN + (placed[ends] - placed[starts] - starts * total) * PLACED) % MODULUS
        cut = np.ones(len(starts), bool)
        for d in range(1, RADIUS + 1):
            other = line[d:] != line[:-d]
            cut[d:] &= other | (number[d:] < number[:-d])
            cut[:-d] &= other | (number[:-d] <= number[d:])
        cut[:-1] |= line[1:] != line[:-1]
        cut[-1:] = True
        tail = np.flatnonzero(cut) + 1
        head = np.concatenate(([0], tail[:-1])) if len(tail) else tail
        parts = -(-(tail - head) // LONGEST)
        step = (np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)) * LONGEST
        heads = np.repeat(head, parts) + step
        return heads, np.minimum(heads + LONGEST, np.repeat(tail, parts))

    def beside(self, units: np.ndarray, way: int) -> list[np.ndarray]:
        """Hashes of the ``NEAR`` words before (-1) or after (1) units, nearest first, and the steps between them, packed into numbers.

        A word that isn't there has hash 0 and step 0; a step too long has 0.
        """
        at = self.head[units] if way < 0 else self.tail[units] - 1
        hashes = [np.zeros(len(units), np.int64) for _ in range(NEAR // HASHES)]
        steps = [np.zeros(len(units), np.int64) for _ in range(NEAR // STEPS)]
        own, edge, before = self.text[units], self.starts if way < 0 else self.ends, at
        for j in range(NEAR):
            word = at + way * (j + 1)
            there = (word >= 0) & (word < len(self.hashes))
            word = np.clip(word, 0, max(0, len(self.hashes) - 1))
            there &= self.word_text[word] == own
            value = np.maximum((self.hashes[word] >> _U64(64 - HASH_BITS)).astype(np.int64), 1)
            step = np.abs(edge[word] - edge[before])
            hashes[j // HASHES] |= np.where(there, value, 0) << (HASH_BITS * (j % HASHES))
            steps[j // STEPS] |= np.where(there & (step < 1 << STEP_BITS), step, 0) << (STEP_BITS * (j % STEPS))
            before = word
        return hashes + steps


def marks(docs: DataFrame) -> np.ndarray:
    """Bitmap (2^BITS bits) of the digests that come up at two places or more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, size=SLICE):
                values, counts = np.unique(Units(part.column(0).to_pylist()).digests, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(values.view(np.int64)), pa.array(counts.astype(np.int32))], ["value", "n"])

    seen = docs.select("text").mapInArrow(run, "value long, n int").groupBy("value").agg(F.sum("n").alias("n")).filter("n > 1")
    cell = F.col("value").bitwiseAND(F.lit((1 << BITS) - 1))
    packed = seen.select(F.shiftright(cell, 6).alias("at"), F.expr("shiftleft(1L, cast(value & 63 AS INT))").alias("bit")).groupBy("at").agg(F.expr("bit_or(bit)").alias("bits"))
    bitmap = np.zeros(1 << (BITS - 6), np.int64)
    found = packed.toArrow()  # 2^(BITS - 6) rows at most
    bitmap[found.column("at").to_numpy()] = found.column("bits").to_numpy()
    return bitmap


BESIDE = [[f"{side}h{i}" for i in range(NEAR // HASHES)] + [f"{side}s{i}" for i in range(NEAR // STEPS)] for side in "lr"]
MARKED = "digest long, doc_id long, copy long, place int, word int, n_words int, start long, end long, " + ", ".join(f"{c} long" for c in sum(BESIDE, []))


def marked_units(docs: DataFrame, bitmap: np.ndarray) -> DataFrame:
    """One row for each unit whose digest is marked; ``copy`` tells rows of one id apart by their text."""
    shared = docs.sparkSession.sparkContext.broadcast(bitmap)
    low = _U64((1 << BITS) - 1)
    names = [x.split()[0] for x in MARKED.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = shared.value.view(_U64)
        for batch in batches:
            for part in slices(batch, size=SLICE):
                texts = part.column(1).to_pylist()
                u = Units(texts)
                at = u.digests & low
                hit = np.flatnonzero((cells[at >> _U64(6)] >> (at & _U64(63))) & _U64(1))
                if not len(hit):
                    continue
                own = u.text[hit]
                copies = np.zeros(len(texts), np.int64)
                for i in np.unique(own).tolist():
                    copies[i] = xxhash.xxh3_64_intdigest(texts[i].encode("utf-8", "surrogatepass")) >> 1
                columns = [u.digests[hit].view(np.int64), copies[own], u.place[hit].astype(np.int32), u.word[hit].astype(np.int32), (u.tail - u.head)[hit].astype(np.int32)]
                columns += [u.starts[u.head[hit]], u.ends[u.tail[hit] - 1], *u.beside(hit, -1), *u.beside(hit, 1)]
                arrays = [pa.array(c) for c in columns]
                yield pa.RecordBatch.from_arrays([arrays[0], part.column(0).take(pa.array(own)), *arrays[1:]], names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, MARKED)


def _same(a: str, b: str) -> Column:
    """How many of the hashes in two numbers are the same from the first on."""
    differ = F.col(a).bitwiseXOR(F.col(b))
    trailing_zeros = F.bit_count(differ.bitwiseAND(-differ) - 1)
    return F.least(F.floor(trailing_zeros / HASH_BITS), F.lit(HASHES)).cast("int")


def _extent(side: str) -> tuple[Column, Column]:
    """Words by which a unit can be extended on one side ('l' or 'r'), and the characters of so many (read from _l or _r)."""
    words = F.lit(0)
    for i in reversed(range(NEAR // HASHES)):
        own = _same(f"{side}h{i}", f"first.{side}h{i}")
        words = F.when(own < HASHES, own).otherwise(own + words)
    step = lambda j: F.shiftright(f"{side}s{j // STEPS}", STEP_BITS * (j % STEPS)).bitwiseAND(F.lit((1 << STEP_BITS) - 1))
    words = F.least(words, *[F.when(step(j) == 0, j).otherwise(NEAR) for j in range(NEAR)])
    chars = sum((F.when(F.lit(j) < F.col(f"_{side}"), step(j)).otherwise(0) for j in range(NEAR)), F.lit(0))
    return words.cast("int"), chars.cast("long")


RANK = ("doc_id", "copy", "place")


def duplicates(docs: DataFrame) -> DataFrame:
    """Units that stand earlier in the corpus: doc_id, copy, place, word, n_words, start, end, first (its rank and start), and how far they can be extended."""
    units = stage(marked_units(docs, marks(docs)), "line-units")
    rank = [F.col("doc_id").isNull().alias("n"), *RANK]
    first = units.groupBy("digest").agg(F.min(F.struct(*rank, "start", *[c for side in BESIDE for c in side if "h" in c])).alias("first"), F.count(F.lit(1)).alias("seen")).filter("seen > 1")
    first = stage(first, "line-first")
    limit = int(first.agg(F.sum("seen")).collect()[0][0] or 0) // HEAVY
    heavy, light = first.filter(F.col("seen") > limit), first.filter(F.col("seen") <= limit)
    is_heavy = F.broadcast(heavy.select("digest"))
    joined = units.join(F.broadcast(heavy), "digest").unionByName(units.join(is_heavy, "digest", "left_anti").join(light.hint("merge"), "digest")) if limit else units.join(first.hint("merge"), "digest")
    later = ~(F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("copy") == F.col("first.copy")) & (F.col("place") == F.col("first.place")))
    (left, left_chars), (right, right_chars) = _extent("l"), _extent("r")
    return joined.filter(later).withColumns({"_l": left, "_r": right}).select(
        *RANK, "word", "n_words", "start", "end", F.col("first.doc_id").alias("first_doc_id"), F.col("first.start").alias("first_start"),
        (F.col("word") - F.col("_l")).alias("from_word"), (F.col("word") + F.col("n_words") + F.col("_r")).alias("to_word"), (F.col("start") - left_chars).alias("from"), (F.col("end") + right_chars).alias("to"),
    )


def find(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """The passages that stand earlier: doc_id, start, end, n_words, first_doc_id, first_start (of the passage's first whole unit), copy.

    Runs are islands of consecutive duplicates; all windows and sums below go by document, whose rows are no
    more than its units, on one exchange.
    """
    ship(docs.sparkSession)
    text = Window.partitionBy("doc_id", "copy")
    dup = duplicates(docs).repartition("doc_id", "copy").dropDuplicates(list(RANK))
    run = dup.withColumn("_run", F.col("place") - F.row_number().over(text.orderBy("place"))).groupBy("doc_id", "copy", "_run")
    runs = run.agg(
        F.min_by("from_word", "place").alias("from_word"), F.max_by("to_word", "place").alias("to_word"), F.min_by("from", "place").alias("from"), F.max_by("to", "place").alias("to"),
        F.min_by(F.struct("first_doc_id", "first_start"), "place").alias("first"),
    )
    reached = F.max("to_word").over(text.orderBy("from_word", "to_word").rowsBetween(Window.unboundedPreceding, -1))
    apart = runs.withColumn("_new", F.when(F.col("from_word") <= reached, 0).otherwise(1))
    passage = apart.withColumn("_passage", F.sum("_new").over(text.orderBy("from_word", "to_word").rowsBetween(Window.unboundedPreceding, 0))).groupBy("doc_id", "copy", "_passage")
    found = passage.agg(F.min("from").alias("start"), F.max("to").alias("end"), (F.max("to_word") - F.min("from_word")).alias("n_words"), F.min_by("first", "from_word").alias("first"))
    return found.filter(F.col("n_words") >= min_words).select("doc_id", "start", "end", "n_words", F.col("first.first_doc_id").alias("first_doc_id"), F.col("first.first_start").alias("first_start"), "copy")


def cut(text: str, spans: list[tuple[int, int]]) -> str:
    """The text without the given spans (overlapping ones as one)."""
    out, at = [], 0
    for a, b in sorted(set(spans)):
        if a > at:
            out.append(text[at:a])
        at = max(at, b)
    return "".join([*out, text[at:]])


def remove(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """The pipeline's stage: texts without their repeated passages; n_chars follows, all rows and columns stay.

    Only rows whose id has a passage move to their removal list; the others are passed through where the ids
    are few enough to broadcast (counted), and beyond that all rows are joined by id.
    """
    ship(docs.sparkSession)
    spans = stage(find(docs, min_words).select("doc_id", "copy", "start", "end"), "line-removals")
    cuts = spans.groupBy(F.col("doc_id").alias("_id")).agg(F.collect_set(F.struct("copy", "start", "end")).alias("_cuts"))
    names, types = docs.columns, docs.schema
    ids = spans.select("doc_id").distinct()
    here = docs["doc_id"].cast("long").eqNullSafe(cuts["_id"])
    if ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS:
        touched = F.broadcast(ids.select(F.col("doc_id").alias("_touched")))
        mine = docs["doc_id"].cast("long").eqNullSafe(touched["_touched"])
        rest = docs.join(touched, mine, "left_anti")
        rows = docs.join(touched, mine, "left_semi").join(cuts, here).select(*[docs[c] for c in names], cuts["_cuts"])
    else:
        rest = None
        rows = docs.join(cuts, here, "left").select(*[docs[c] for c in names], cuts["_cuts"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                at = names.index("text")
                was = part.column(at).to_pylist()
                now = []
                for text, own in zip(was, part.column(len(names)).to_pylist(), strict=True):
                    if text and own:
                        copy = xxhash.xxh3_64_intdigest(text.encode("utf-8", "surrogatepass")) >> 1
                        text = cut(text, [(s["start"], s["end"]) for s in own if s["copy"] == copy])
                    now.append(text)
                columns = [part.column(i) for i in range(len(names))]
                columns[at] = pa.array(now, part.schema.field(at).type)
                if "n_chars" in names:
                    k = names.index("n_chars")
                    columns[k] = pa.array([old if a == b else len(b) for a, b, old in zip(was, now, columns[k].to_pylist(), strict=True)], part.schema.field(k).type)
                yield pa.RecordBatch.from_arrays(columns, schema=pa.schema([part.schema.field(i) for i in range(len(names))]))

    changed = rows.mapInArrow(run, types)
    return changed if rest is None else changed.unionByName(rest)
