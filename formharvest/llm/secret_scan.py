"""Secret scan: fixed patterns plus a battery of randomness tests with false-discovery control.

Base spans come from three patterns (assignments, access keys, long hexadecimal runs). Further spans are
runs of token characters that look drawn at random from the encoding inferred for them:

* battery: chi-squared uniformity over the alphabet, a runs test about the median symbol and lag-1 serial
  correlation. A token must *pass* all three (Bonferroni level ``alpha``): a text-like token fails them.
* a short text-like token passes such tests for want of power. So each token also has a p-value against
  ordinary text: the likelihood ratio of an even draw to the corpus's own neighbouring characters, which
  grows with every symbol and so tells keys of 20 symbols too. Benjamini-Hochberg over all tokens of the corpus, by encoding and length band, keeps the
  expected share of false discoveries under ``fdr``.

The p-values are counted in bins (rounded up, so control is conservative), a few hundred cells whatever
the corpus.

Offsets are code points, ends exclusive. Edge cases: null is empty; no spans give empty strings; repeated
rows and texts are scanned each; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from formharvest.llm._io import ship, stage
from formharvest.llm._text import slices

#: The base patterns.
ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]{12,}")
HEX = re.compile(r"[0-9a-f]{32,}")
TOKEN = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
#: Pieces of a token run: between ``=``, and between further separators.
CUTS = tuple(re.compile(f"[{c}]{{20,}}") for c in ("A-Za-z0-9+/_-", "A-Za-z0-9_-", "A-Za-z0-9+/", "A-Za-z0-9"))
KINDS = ("assign", "access", "hex", "random")
#: Encodings in the order they are tried: name, alphabet.
ENCODINGS = (
    ("hex", "0123456789abcdef"),
    ("HEX", "0123456789ABCDEF"),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("lower", "abcdefghijklmnopqrstuvwxyz"),
    ("base36", "abcdefghijklmnopqrstuvwxyz0123456789"),
    ("alnum", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"),
    ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
    ("base64url", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_"),
)
TOKEN_CHARACTER = re.compile(r"[A-Za-z0-9+/_-]")
#: Weight of single-letter frequencies in those of pairs.
PRIOR = 5.0
#: Kinds that follow lower, upper, digit, separator in names and paths (snake and camel case): assumed, not measured.
NAMES = np.asarray([[0.80, 0.06, 0.04, 0.10], [0.45, 0.45, 0.04, 0.06], [0.06, 0.04, 0.75, 0.15], [0.60, 0.20, 0.18, 0.02]])
BANDS = (20, 32, 48, 64, 128)
#: p-values are counted in bins of this many per factor of ten, down to 1e-30.
BINS_PER_DECADE, DECADES = 8, 30
#: Level of a stratum in which nothing is found.
NEVER = 1 << 30

_SETS = [(name, frozenset(a), {c: i for i, c in enumerate(a)}) for name, a in ENCODINGS]
SPAN = T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("kind", T.StringType())])


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the base patterns, leftmost and non-overlapping per kind."""
    out = [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 8]
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text)]
    out += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


def infer_encoding(token: str) -> int | None:
    symbols = frozenset(token)
    return next((i for i, (_, alphabet, _) in enumerate(_SETS) if symbols <= alphabet), None)


def _normal_tail(z: float) -> float:
    return 0.5 * math.erfc(z / math.sqrt(2))


def _chi_tail(x: float, k: int) -> float:
    """Upper tail of chi-squared (Wilson-Hilferty)."""
    return _normal_tail(((x / k) ** (1 / 3) - (1 - 2 / (9 * k))) / math.sqrt(2 / (9 * k)))


def battery(token: str, encoding: int) -> tuple[float, float, float]:
    """p-values under "drawn evenly and independently from the alphabet": uniformity, runs, serial correlation."""
    index = _SETS[encoding][2]
    values = np.asarray([index[c] for c in token], float)
    n, k = len(values), len(index)
    counts = np.bincount(values.astype(int), minlength=k)
    uniform = _chi_tail(float(k / n * (counts**2).sum() - n), k - 1)
    high = values >= k / 2
    n1 = int(high.sum())
    n2 = n - n1
    if n1 and n2:
        mean = 2 * n1 * n2 / n + 1
        var = 2 * n1 * n2 * (2 * n1 * n2 - n) / (n * n * (n - 1))
        runs = 1 + int((high[1:] != high[:-1]).sum())
        p_runs = 2 * _normal_tail(abs(runs - mean) / math.sqrt(var)) if var > 0 else 1.0
    else:
        p_runs = 2.0 ** (1 - n)
    centred = values - (k - 1) / 2
    r = float((centred[1:] * centred[:-1]).sum()) / ((n - 1) * (k * k - 1) / 12)
    return uniform, p_runs, 2 * _normal_tail(abs(r) * math.sqrt(n - 1))


def text_model(pairs: np.ndarray) -> np.ndarray:
    """log10 chance of each ASCII character after each other inside a run of ordinary text.

    Kind of character (lower, upper, digit, separator) given the kind before, then a letter given the letter before
    whatever their case (a capital after a small letter starts a word), or a digit or separator by frequency.
    Kinds are half the corpus's, half those of names and paths, which prose lacks. ``pairs``: counts of neighbours over the corpus.
    """
    alphabet = [c for c in range(128) if TOKEN_CHARACTER.fullmatch(chr(c))]
    kind = {c: 0 if chr(c).islower() else 1 if chr(c).isupper() else 2 if chr(c).isdigit() else 3 for c in alphabet}
    fold = {c: ord(chr(c).lower()) - 97 if kind[c] < 2 else 26 for c in alphabet}
    kinds, letters, single = np.ones((4, 4)), np.zeros((27, 26)), np.ones(128)
    for x in alphabet:
        for y in alphabet:
            n = float(pairs[x, y])
            kinds[kind[x], kind[y]] += n
            single[y] += n
            if kind[x] < 2 and kind[y] < 2 and (kind[x], kind[y]) != (0, 1):
                letters[fold[x], fold[y]] += n
    for y in alphabet:
        if kind[y] < 2:  # words start after blanks as well
            letters[26, fold[y]] += float(pairs[[x for x in range(128) if not chr(x).isalpha()], y].sum())
    common = letters.sum(axis=0) + 1
    letters = (letters + PRIOR * common / common.sum()) / (letters.sum(axis=1, keepdims=True) + PRIOR)
    kinds = (kinds / kinds.sum(axis=1, keepdims=True) + NAMES) / 2
    rest = {k: sum(single[c] for c in alphabet if kind[c] == k) for k in (2, 3)}
    size = {2: 10, 3: len(alphabet) - 62}
    out = np.zeros((128, 128))
    for x in alphabet:
        for y in alphabet:
            before = 26 if (kind[x], kind[y]) == (0, 1) else fold[x]
            out[x, y] = kinds[kind[x], kind[y]] * (letters[before, fold[y]] if kind[y] < 2 else (single[y] / rest[kind[y]] + 1 / size[kind[y]]) / 2)
    return np.log10(out, out=np.full((128, 128), -300.0), where=out > 0)


def text_p(token: str, encoding: int, model: np.ndarray) -> float:
    """Bound on the chance that text is so much likelier under an even draw than under the text model.

    A likelihood ratio exceeds t with a chance of at most 1 / t under the model below the line (Markov), whatever
    the length; the number of encodings pays for having chosen one by the token.
    """
    codes = np.frombuffer(token.encode("ascii"), np.uint8)
    ratio = -(len(codes) - 1) * math.log10(len(ENCODINGS[encoding][1])) - float(model[codes[:-1], codes[1:]].sum())
    return min(1.0, len(ENCODINGS) * 10.0 ** -min(ratio, 300.0)) if ratio > 0 else 1.0


def band(n: int) -> int:
    return sum(n >= b for b in BANDS) - 1


def scan(docs: DataFrame, model: np.ndarray, alpha: float) -> DataFrame:
    """doc_id, base spans and the candidate tokens of every text, each with its band and p-value bin (0: fails the battery)."""
    ship(docs.sparkSession)
    row = T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("encoding", T.IntegerType()), T.StructField("band", T.IntegerType()), T.StructField("bin", T.IntegerType())])
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("base", T.ArrayType(SPAN)), T.StructField("candidates", T.ArrayType(row))])
    arrow_base = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())]))
    arrow_candidates = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("encoding", pa.int32()), ("band", pa.int32()), ("bin", pa.int32())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                bases, found = [], []
                for text in part.column(1).to_pylist():
                    text = text or ""
                    spans = base_spans(text)
                    rows = [{"start": a, "end": b, "encoding": e, "band": band(b - a), "bin": weigh(text[a:b], e, model, alpha)} for a, b, e in candidates(text, spans)]
                    bases.append([{"start": s, "end": e, "kind": k} for s, e, k in spans])
                    found.append(rows)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(bases, arrow_base), pa.array(found, arrow_candidates)], ["doc_id", "base", "candidates"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def character_pairs(docs: DataFrame) -> np.ndarray:
    """Counts of neighbouring ASCII characters over all texts (workers count, Spark adds 128 x 128 cells up)."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << 16, np.int64)
        for batch in batches:
            for part in slices(batch):
                data = np.frombuffer("\n".join(t for t in part.column(0).to_pylist() if t).encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint16)
                total += np.bincount(data[:-1] << 8 | data[1:], minlength=1 << 16)
        total = total.reshape(256, 256)[:128, :128].ravel()
        cells = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(cells.astype(np.int32)), pa.array(total[cells])], ["code", "n"])

    out = np.zeros(128 * 128, np.int64)
    for r in docs.select("text").mapInArrow(run, "code int, n long").groupBy("code").agg(F.sum("n").alias("n")).collect():
        out[r["code"]] = r["n"]
    return out.reshape(128, 128)


def thresholds(bins: dict[tuple[int, int], dict[int, int]], fdr: float) -> dict[tuple[int, int], int]:
    """Benjamini-Hochberg per stratum over binned p-values: the least bin (of -log10 p) that is kept."""
    out = {}
    for stratum, counts in bins.items():
        total, above, least = sum(counts.values()), 0, None
        for b in sorted(counts, reverse=True):
            above += counts[b]
            if 10 ** (-b / BINS_PER_DECADE) <= fdr * above / total:
                least = b
        if least is not None:
            out[stratum] = least
    return out


def weigh(token: str, encoding: int, model: np.ndarray, alpha: float) -> int:
    """Bin of the p-value against text of a token that passes the battery; 0 for one that fails."""
    return bin_of(text_p(token, encoding, model)) if min(1.0, 3 * min(battery(token, encoding))) >= alpha else 0


def fit_levels(found: DataFrame, fdr: float) -> dict[tuple[int, int], int]:
    """Benjamini-Hochberg levels by (encoding, length band) from all candidates of a ``scan``."""
    cells = found.select(F.explode("candidates").alias("c")).groupBy("c.encoding", "c.band", "c.bin").count()
    strata: dict[tuple[int, int], dict[int, int]] = {}
    for r in cells.collect():  # at most encodings x bands x bins cells
        strata.setdefault((r["encoding"], r["band"]), {})[r["bin"]] = r["count"]
    return thresholds(strata, fdr)


def find_secrets(docs: DataFrame, alpha: float = 0.001, fdr: float = 0.001) -> DataFrame:
    """doc_id, base spans and all spans (array of start, end, kind, in order) of every row."""
    model = text_model(character_pairs(docs))
    found = stage(scan(docs, model, alpha), "secret-scan")
    levels = fit_levels(found, fdr)
    arrow_spans = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())]))

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = []
            for base, candidates in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                more = [{"start": c["start"], "end": c["end"], "kind": "random"} for c in candidates if c["bin"] >= levels.get((c["encoding"], c["band"]), NEVER)]
                spans.append(sorted(base + more, key=lambda s: (s["start"], KINDS.index(s["kind"]))))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(spans, arrow_spans)], ["doc_id", "base", "spans"])

    return found.mapInArrow(decide, T.StructType([found.schema["doc_id"], found.schema["base"], T.StructField("spans", T.ArrayType(SPAN))]))


def bin_of(p: float) -> int:
    return int(min(DECADES * BINS_PER_DECADE, max(0, math.floor(-math.log10(max(p, 1e-300)) * BINS_PER_DECADE))))


def join_spans(column: str):
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(column, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def outside(a: int, b: int, base: list[tuple[int, int, str]]) -> Iterator[tuple[int, int]]:
    """The parts of a..b that no base span (in order) covers."""
    for s, e, _ in base:
        if e > a and s < b:
            if s > a:
                yield a, s
            a = max(a, e)
    if a < b:
        yield a, b


def candidates(text: str, base: list[tuple[int, int, str]]) -> list[tuple[int, int, int]]:
    """(start, end, encoding) of the token runs and of their pieces between separators, without what base spans cover.

    ``=`` ends a piece (padding, names before a value). A piece is weighed whole where an alphabet holds it, and so
    is each of its own pieces between ``/ +``, between ``_ -`` and between all four: which of them belong to a key
    can't be told from outside.
    """
    out = set()
    for m in TOKEN.finditer(text):
        for a, b in outside(m.start(), m.end(), base):
            for cut in CUTS:
                for piece in cut.finditer(text, a, b):
                    code = infer_encoding(piece.group())
                    if code is not None:
                        out.add((*piece.span(), code))
    return sorted(out)


def cut_spans(text: str, spans: list[tuple[int, int, str]]) -> str:
    """The text with every span (overlapping ones as one) replaced by [kind] of its first."""
    out, done = [], 0
    for a, b, kind in sorted(spans):
        if a >= done:
            out += [text[done:a], f"[{kind}]"]
        done = max(done, b)
    return "".join([*out, text[done:]])


def redact(docs: DataFrame, alpha: float = 0.001, fdr: float = 0.001) -> DataFrame:
    """The pipeline's stage: every span becomes ``[kind]`` in the text; n_chars follows where the column exists. All rows and columns stay.

    The levels are set once from the whole table and applied while reading it again, so texts are never shuffled.
    """
    model = text_model(character_pairs(docs))
    levels = fit_levels(scan(docs, model, alpha), fdr)

    def clean(text: str | None) -> str | None:
        if not text:
            return text
        base = base_spans(text)
        more = [(a, b, "random") for a, b, e in candidates(text, base) if weigh(text[a:b], e, model, alpha) >= levels.get((e, band(b - a)), NEVER)]
        return cut_spans(text, base + more) if base or more else text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.schema.names
            at = names.index("text")
            for part in slices(batch):
                was = part.column(at).to_pylist()
                now = [clean(t) for t in was]
                columns = list(part.columns)
                columns[at] = pa.array(now, part.schema.field(at).type)
                if "n_chars" in names:
                    k = names.index("n_chars")
                    columns[k] = pa.array([old if a == b else len(b) for a, b, old in zip(was, now, columns[k].to_pylist(), strict=True)], part.schema.field(k).type)
                yield pa.RecordBatch.from_arrays(columns, schema=part.schema)

    return docs.mapInArrow(run, docs.schema)


def digest(spans: list[tuple[int, int, str]]) -> str:
    """SHA-256 of the joined spans (the test's reference form)."""
    return hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, e, k in spans).encode()).hexdigest()
