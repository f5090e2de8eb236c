"""N-best encoding (and decoding) with a sentence-piece vocabulary.

A text's piece lattice has an edge for every vocabulary piece at every place, and byte pieces for a character
that no piece covers. The forward Viterbi pass gives the best score from the start to every place; these
scores are exact heuristics for an A-star search that runs backward from the end, which therefore yields the
segmentations in falling order of score.

The lattice falls apart at places that no piece crosses (before a blank mark, around line feeds, between a
letter and punctuation - checked against the vocabulary when it is loaded). So a text is a row of chunks:

* chunks are scored together in numpy, once per distinct chunk and worker (a bounded cache): forward and
  backward Viterbi give the best path and the *gap* to the second best (the best edge off the best path);
* in a text's N best segmentations at most N - 1 chunks deviate from their best, and those are among the
  N - 1 chunks of smallest gap; only these are searched by A-star, and their lists are merged.

Scores: the vocabulary file ranks its pieces (merge order); rank r counts as log probability
-log(r + 2.7) ("zipf", the default), or the stored score is used as it is ("stored").

Edge cases: null or empty: no pieces, one segmentation of score 0; fewer than N segmentations: those there
are; equal scores: order by the search's fixed rule, the same for equal texts; decoding gives back every text
exactly, literal blank marks included (they are encoded as bytes); other columns are ignored; an empty
table gives an empty result.
"""

from __future__ import annotations

import heapq
import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from formharvest.llm._io import ship
from formharvest.llm._text import slices

N_BEST = 4
MARK = "▁"
#: Chunks up to this length are scored in numpy and cached; longer ones one at a time.
SHORT = 40
CACHE = 250_000

_LETTER = "A-Za-zÀ-ɏ"
_CLOSE = ".,;:!?|"
_CHUNK = re.compile(f"\n|{MARK}*[{_LETTER}]+(?=[{_CLOSE}{MARK}\n]|$)|{MARK}*[^{MARK}\n]+|{MARK}+")
_PLAIN = re.compile(f"\n|{MARK}*[^{MARK}]+|{MARK}+")
_NEG = -1e30
_MODELS: dict[tuple, NBest] = {}


def default_model() -> str:
    from formharvest import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class NBest:
    """Vocabulary, chunk cache and search."""

    def __init__(self, path: str, scores: str = "zipf") -> None:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size())]
        self.byte_ids = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.raw = [p.replace(MARK, " ").encode("utf-8", "surrogatepass") for p in self.pieces]
        for b, i in enumerate(self.byte_ids):
            self.raw[i] = bytes([b])
        plain = [i for i in range(len(self.pieces)) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
        best = max(sp.get_score(i) for i in plain)
        value = (lambda s: float(-np.log(best - s + 2.7))) if scores == "zipf" else float
        self.score = {self.pieces[i]: (value(sp.get_score(i)), i) for i in plain}
        self.unknown = min(s for s, _ in self.score.values()) - 10.0
        self.longest = max(map(len, self.score))
        crossing = re.compile(f"[{_LETTER}][{_CLOSE}]|[^{MARK}]{MARK}|.\n|\n.", re.S)
        self.chunks = _PLAIN if any(crossing.search(p) for p in self.score) else _CHUNK
        if any(re.search(f"[^{MARK}]{MARK}", p) for p in self.score):
            self.chunks = re.compile(".+", re.S)  # a vocabulary with pieces over blanks: the text is one chunk
        base = 0x9E3779B97F4A7C15
        powers = [np.full(1 << 20, x, np.uint64) for x in (base, pow(base, -1, 1 << 64))]
        for x in powers:
            x[0] = 1
        self._up, self._down = (np.multiply.accumulate(x) for x in powers)
        self._tables = {}
        for size in range(1, self.longest + 1):
            own = [p for p in self.score if len(p) == size]
            if own:
                points = np.asarray([[ord(c) for c in p] for p in own], np.uint64)
                keys = (points * self._up[:size]).sum(axis=1, dtype=np.uint64)
                order = np.argsort(keys)
                self._tables[size] = (keys[order], np.asarray([self.score[p][0] for p in own])[order], np.asarray([self.score[p][1] for p in own], np.int32)[order])
        self.clear()

    def clear(self) -> None:
        self.index: dict[str, int] = {}
        self.best, self.gap = array("d"), array("d")
        self.ids, self.ends = array("i"), array("q", [0])
        self.lists: dict[str, list[tuple[float, list[int]]]] = {}

    # -- many short chunks together ------------------------------------------------------------------

    def learn(self, fresh: list[str]) -> None:
        """Best path, its score and the gap to the second best of new chunks."""
        fresh.sort(key=len, reverse=True)
        sizes = np.asarray([len(c) for c in fresh])
        base = np.concatenate([[0], np.cumsum(sizes)])
        points = np.frombuffer("".join(fresh).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        total = len(points)
        room = np.repeat(base[1:], sizes) - np.arange(total)  # characters to the end of the chunk
        run = np.concatenate([np.zeros(1, np.uint64), np.cumsum(points * self._up[:total], dtype=np.uint64)])
        score = np.full((self.longest + 1, total), _NEG)
        piece = np.zeros((self.longest + 1, total), np.int32)
        for size, (keys, values, ids) in self._tables.items():
            at = np.flatnonzero(room >= size)
            if not len(at):
                continue
            own = (run[at + size] - run[at]) * self._down[at]
            found = np.minimum(np.searchsorted(keys, own), len(keys) - 1)
            hit = keys[found] == own
            score[size, at[hit]] = values[found[hit]]
            piece[size, at[hit]] = ids[found[hit]]
        bare = score[1] <= _NEG
        score[1, bare], piece[1, bare] = self.unknown, -1
        node = base[:-1] + np.arange(len(fresh))  # a chunk has one node more than characters
        forward = np.full(total + len(fresh), _NEG)
        back = np.zeros(total + len(fresh), np.int64)
        forward[node] = 0
        longest = int(sizes[0])
        alive = np.searchsorted(-sizes, -np.arange(longest + 2), side="right")  # chunks of at least so many characters
        for end in range(1, longest + 1):
            n = alive[end]
            for size in range(1, min(self.longest, end) + 1):
                new = forward[node[:n] + end - size] + score[size, base[:n] + end - size]
                better = new > forward[node[:n] + end]
                forward[node[:n][better] + end] = new[better]
                back[node[:n][better] + end] = size
        backward = np.full(total + len(fresh), _NEG)
        backward[node + sizes] = 0
        for gone in range(1, longest + 1):  # characters from the place to the chunk's end
            n = alive[gone]
            place = sizes[:n] - gone
            for size in range(1, min(self.longest, gone) + 1):
                new = score[size, base[:n] + place] + backward[node[:n] + place + size]
                backward[node[:n] + place] = np.maximum(backward[node[:n] + place], new)
        at, steps = sizes.copy(), []
        chunks = np.arange(len(fresh))
        while len(chunks):
            size = back[node[chunks] + at[chunks]]
            start = base[chunks] + at[chunks] - size
            steps.append((chunks, start, size, piece[size, start]))
            score[size, start] = _NEG
            at[chunks] -= size
            chunks = chunks[at[chunks] > 0]
        owner = np.repeat(np.arange(len(fresh)), sizes)
        off = np.full(total, _NEG)
        for size in self._tables:
            ok = np.flatnonzero(room >= size)
            shift = ok + owner[ok]
            off[ok] = np.maximum(off[ok], forward[shift] + score[size, ok] + backward[shift + size])
        second = np.maximum.reduceat(off, base[:-1])
        best = forward[node + sizes]
        chunk, start, size, ids = (np.concatenate(x) for x in zip(*steps, strict=True))
        order = np.lexsort((start, chunk))
        chunk, start, ids = chunk[order], start[order], ids[order]
        if (ids < 0).any():
            flat, counts = [], np.zeros(len(fresh), np.int64)
            for c, p, i in zip(chunk.tolist(), start.tolist(), ids.tolist(), strict=True):
                more = [i] if i >= 0 else self.bytes_of(chr(int(points[p])))
                flat += more
                counts[c] += len(more)
        else:
            flat, counts = ids, np.bincount(chunk, minlength=len(fresh))
        first = len(self.best)
        self.index.update(zip(fresh, range(first, first + len(fresh)), strict=True))
        self.best.frombytes(best.tobytes())
        self.gap.frombytes(np.where(second > _NEG / 2, best - second, np.inf).tobytes())
        self.ends.frombytes((self.ends[-1] + np.cumsum(counts)).astype(np.int64).tobytes())
        self.ids.frombytes(np.asarray(flat, np.int32).tobytes())

    def bytes_of(self, character: str) -> list[int]:
        return [self.byte_ids[b] for b in character.encode("utf-8", "surrogatepass")]

    # -- one chunk ------------------------------------------------------------------------------------

    def search(self, chunk: str, n: int) -> list[tuple[float, list[int]]]:
        """The n best segmentations of a chunk: forward Viterbi, then A-star from the end."""
        into: list[list[tuple[int, float, int]]] = [[] for _ in range(len(chunk) + 1)]  # edges by their end
        forward = [_NEG] * (len(chunk) + 1)
        forward[0] = 0.0
        for start in range(len(chunk)):
            for size in range(1, min(self.longest, len(chunk) - start) + 1):
                found = self.score.get(chunk[start : start + size])
                if found is None and size == 1:
                    found = (self.unknown, -1)
                if found is not None:
                    into[start + size].append((start, found[0], found[1]))
                    if forward[start] + found[0] > forward[start + size]:
                        forward[start + size] = forward[start] + found[0]
        heap: list = [(-forward[-1], 0, len(chunk), 0.0, None)]
        count, out = 1, []
        while heap and len(out) < n:
            _, _, at, behind, path = heapq.heappop(heap)
            if at == 0:
                ids = []
                while path is not None:
                    (start, piece), path = path
                    ids += [piece] if piece >= 0 else self.bytes_of(chunk[start])
                out.append((behind, ids))
                continue
            for start, value, piece in into[at]:
                heapq.heappush(heap, (-(forward[start] + value + behind), count, start, behind + value, ((start, piece), path)))
                count += 1
        return out

    def listed(self, chunk: str, n: int) -> list[tuple[float, list[int]]]:
        key = chunk
        found = self.lists.get(key)
        if found is None or len(found) < n:
            found = self.search(chunk, n)
            if len(chunk) <= SHORT:
                if len(self.lists) > CACHE // 4:
                    self.lists.clear()
                self.lists[key] = found
        return found[:n]

    # -- texts ----------------------------------------------------------------------------------------

    def split(self, text: str) -> list[str]:
        """Chunks of a text; blanks are marks, and a mark is put before the first character."""
        if MARK not in text:
            return self.chunks.findall(MARK + text.replace(" ", MARK)) if text else []
        out: list[str] = []
        for i, part in enumerate(text.split(MARK)):
            out += ["\0" + MARK] if i else []  # a literal mark: bytes
            part = part.replace(" ", MARK)
            out += self.chunks.findall(part if i else MARK + part)
        return out

    def encode(self, texts: list[str | None], n: int = N_BEST) -> list[list[tuple[float, np.ndarray]]]:
        """(score, ids) of the n best segmentations of each text, best first."""
        split = [self.split(t) if t else [] for t in texts]
        if len(self.index) > CACHE:
            self.clear()
        get = self.index.get
        known = [np.array([get(c, -1) for c in row], np.int64) for row in split]
        unknown = [i for i, own in enumerate(known) if len(own) and own.min() < 0]
        fresh = [c for c in {split[i][k] for i in unknown for k in np.flatnonzero(known[i] < 0).tolist()} if len(c) <= SHORT and c[0] != "\0"]
        for i in range(0, len(fresh), 20_000):
            self.learn(fresh[i : i + 20_000])
        for i in unknown:
            known[i] = np.array([get(c, -1) for c in split[i]], np.int64)
        best, gap, ids, ends = np.frombuffer(self.best), np.frombuffer(self.gap), np.frombuffer(self.ids, np.int32), np.frombuffer(self.ends, np.int64)
        out = [self._encode(row, own, n, best, gap, ids, ends) for row, own in zip(split, known, strict=True)]
        del best, gap, ids, ends
        return out

    def _encode(self, row: list[str], own: np.ndarray, n: int, best: np.ndarray, gap: np.ndarray, ids: np.ndarray, ends: np.ndarray) -> list[tuple[float, np.ndarray]]:
        if not row:
            return [(0.0, np.zeros(0, np.int32))]
        odd = np.flatnonzero(own < 0)
        gaps, scores = gap[own] if len(gap) else np.full(len(row), np.inf), best[own] if len(best) else np.zeros(len(row))
        starts, sizes = (ends[own], ends[own + 1] - ends[own]) if len(ends) > 1 else (np.zeros(len(row), np.int64),) * 2
        long: dict[int, list[tuple[float, list[int]]]] = {}
        for i in odd.tolist():
            found = [(self.unknown, self.bytes_of(MARK))] if row[i][0] == "\0" else self.search(row[i], n)
            long[i] = found
            scores[i], sizes[i], gaps[i] = found[0][0], len(found[0][1]), (found[0][0] - found[1][0] if len(found) > 1 else np.inf)
        places = np.concatenate([[0], np.cumsum(sizes)])
        if len(odd):
            starts = starts.copy()
            extra, at = [], len(ids)
            for i in odd.tolist():
                starts[i] = at
                extra.append(np.asarray(long[i][0][1], np.int32))
                at += len(extra[-1])
            ids = np.concatenate([ids, *extra])
        flat = ids[np.repeat(starts - places[:-1], sizes) + np.arange(places[-1])]
        total = float(scores.sum())
        out = [(total, flat)]
        if n == 1:
            return out
        few = np.argsort(gaps, kind="stable")[: n - 1] if len(gaps) <= 4 * n else self._smallest(gaps, n - 1)
        few = [int(i) for i in few if np.isfinite(gaps[i])]
        options = {}
        for i in few:  # the Viterbi path first: among equal scores the search may find another one first
            own_ids = flat[places[i] : places[i + 1]].tolist()
            found = long[i] if i in long else self.listed(row[i], n)
            options[i] = [(float(scores[i]), own_ids), *(x for x in found if x[1] != own_ids)][:n]
        heap, seen = [(0.0, (0,) * len(few))], {(0,) * len(few)}
        while heap and len(out) <= n:
            loss, choice = heapq.heappop(heap)
            if any(choice):
                parts, at = [], 0
                for k, i in sorted(zip(choice, few, strict=True), key=lambda x: x[1]):
                    if k:
                        parts += [flat[at : places[i]], np.asarray(options[i][k][1], np.int32)]
                        at = places[i + 1]
                out.append((total - loss, np.concatenate([*parts, flat[at:]])))
            for j, i in enumerate(few):
                k = choice[j] + 1
                if k < len(options[i]):
                    following = choice[:j] + (k,) + choice[j + 1 :]
                    if following not in seen:
                        seen.add(following)
                        heapq.heappush(heap, (loss + options[i][k - 1][0] - options[i][k][0], following))
        return out[:n]

    @staticmethod
    def _smallest(gaps: np.ndarray, k: int) -> np.ndarray:
        edge = np.partition(gaps, k - 1)[k - 1]
        low = np.flatnonzero(gaps < edge)
        return np.concatenate([low, np.flatnonzero(gaps == edge)[: k - len(low)]])

    def decode(self, ids: np.ndarray | list[int]) -> str:
        """The text of a segmentation."""
        raw = self.raw
        text = b"".join([raw[i] for i in (ids if isinstance(ids, list) else ids.tolist())]).decode("utf-8", "surrogatepass")
        return text[1:] if text.startswith(" ") else text


def model(path: str, scores: str) -> NBest:
    key = (path, scores)
    if key not in _MODELS:
        _MODELS[key] = NBest(path, scores)
    return _MODELS[key]


def encode(docs: DataFrame, n: int = N_BEST, path: str | None = None, scores: str = "zipf") -> DataFrame:
    """doc_id and, per row, ``segmentations``: array of (score, ids), best first."""
    ship(docs.sparkSession)
    path = path or default_model()
    kind = pa.list_(pa.struct([("score", pa.float64()), ("ids", pa.list_(pa.int32()))]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        engine = model(path, scores)
        for batch in batches:
            for part in slices(batch):
                found = engine.encode(part.column(1).to_pylist(), n)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([[{"score": s, "ids": i} for s, i in x] for x in found], kind)], ["doc_id", "segmentations"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, segmentations array<struct<score:double,ids:array<int>>>")


def decode(encoded: DataFrame, ids: str = "ids", path: str | None = None, scores: str = "zipf") -> DataFrame:
    """doc_id and text of a column of ids (null: null)."""
    ship(encoded.sparkSession)
    path = path or default_model()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        engine = model(path, scores)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([None if x is None else engine.decode(x) for x in batch.column(1).to_pylist()], pa.string())], ["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(ids)).mapInArrow(run, "doc_id long, text string")


def summary(docs: DataFrame, n: int = N_BEST, path: str | None = None, scores: str = "zipf") -> DataFrame:
    """doc_id, n_best, n_pieces, scores, ids_crc32 of the segmentations and whether the best decodes to the text.

    The same segmentations as ``encode``, reduced where they are made (ids are several times the text).
    """
    ship(docs.sparkSession)
    path = path or default_model()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        engine = model(path, scores)
        for batch in batches:
            for part in slices(batch):
                texts = part.column(1).to_pylist()
                found = engine.encode(texts, n)
                columns = [
                    pa.array([len(x) for x in found], pa.int32()),
                    pa.array([len(x[0][1]) for x in found], pa.int64()),
                    pa.array([[round(s, 6) for s, _ in x] for x in found], pa.list_(pa.float64())),
                    pa.array([[zlib.crc32(np.ascontiguousarray(i, "<i4").tobytes()) for _, i in x] for x in found], pa.list_(pa.int64())),
                    pa.array([engine.decode(x[0][1]) == (t or "") for x, t in zip(found, texts, strict=True)], pa.bool_()),
                ]
                yield pa.RecordBatch.from_arrays([part.column(0), *columns], ["doc_id", "n_best", "n_pieces", "scores", "ids_crc32", "round_trip"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_best int, n_pieces long, scores array<double>, ids_crc32 array<long>, round_trip boolean")
