"""Language identification with a string kernel.

Two texts' kernel is the number of byte n-grams (n = 1 .. 3, ASCII letters
lower-cased) that both hold, normalised by the geometric mean of their own
numbers. A Nyström map over landmark texts makes it finite, and one-versus-rest
kernel ridge regression is solved in that space. As the kernel is a product of
presence vectors, landmark matrix, map and weights fold into one matrix of
n-grams by languages: a batch is scored by one product of its presence matrix.

The model is fitted on the driver from a bounded sample: at most `per_language`
labelled texts of every language, fewer of each beyond `languages` languages.
Everything else covers all rows.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from leanarchive.llm.tables import crc_held_out, fresh, map_arrow
from leanarchive.llm.textbytes import LOWER, column, pieces, slices

UNKNOWN = "und"
#: Usual n-grams that a text gets beside its own, so that a few strange ones don't reject a short text.
DOUBT = 8
#: Bytes of texts whose arrays are in memory at a time.
STRETCH = 1 << 19
#: An n-gram in a larger share of a language's texts is usual in all.
COMMON = 0.04


@dataclass
class Table:
    """Numbers of n-grams given as symbols in base `base`; -1 where there is none. Only beginnings that occur have rows."""

    row_of: np.ndarray
    rows: np.ndarray
    base: int

    @classmethod
    def of(cls, got: np.ndarray, n: int, base: int, first: int) -> Table:
        """got: the n-grams, sorted; they are numbered from `first`."""
        lead, last = np.divmod(got, base)
        leads = np.unique(lead)
        row_of = np.zeros(base ** (n - 1), dtype=np.int32)
        row_of[leads] = np.arange(1, len(leads) + 1)
        rows = np.full(((len(leads) + 1), base), -1, dtype=np.int32)
        rows[row_of[lead], last] = np.arange(first, first + len(got))
        return cls(row_of, rows.reshape(-1), base)

    def numbers(self, value: np.ndarray) -> np.ndarray:
        lead, last = np.divmod(value, self.base)
        return self.rows[self.row_of[lead] * np.int64(self.base) + last]


@dataclass
class Grams:
    """Numbers for the n-grams of some texts: code maps bytes to symbols, the last symbol being any other byte."""

    code: np.ndarray
    tables: list[Table]
    size: int

    @classmethod
    def of(cls, data: np.ndarray, offsets: np.ndarray, longest: int = 3) -> Grams:
        symbols = np.unique(LOWER[data])
        code = np.full(256, len(symbols), dtype=np.int32)
        code[symbols] = np.arange(len(symbols), dtype=np.int32)
        base, size, tables = len(symbols) + 1, 0, []
        for n in range(1, longest + 1):
            got = [np.unique(_grams(code[LOWER[part]], at, n, base)[0]) for part, at in _stretches(data, offsets, n)]
            got = np.unique(np.concatenate(got)) if got else np.zeros(0, np.int64)
            tables.append(Table.of(got, n, base, size))
            size += len(got)
        return cls(code, tables, size)

    @property
    def base(self) -> int:
        return self.tables[0].base

    def presence(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """0/1 matrix of texts by n-grams."""
        out = np.zeros((len(offsets) - 1, self.size), dtype=np.float32)
        flat = out.reshape(-1)
        for part, ends in _stretches(data, offsets, len(self.tables)):
            kind = np.int32 if self.base ** len(self.tables) < 1 << 31 else np.int64
            coded, row = self.code[LOWER[part]].astype(kind, copy=False), np.repeat(np.arange(len(ends) - 1, dtype=np.int32), np.diff(ends))
            lead = np.zeros(len(coded), dtype=kind)
            for n, table in enumerate(self.tables, 1):
                m = max(0, len(coded) - n + 1)
                if n > 1:
                    lead = lead[:m] * kind(self.base) + coded[n - 2 : n - 2 + m]
                number = table.rows[table.row_of[lead[:m]] * kind(self.base) + coded[n - 1 : n - 1 + m]]
                ok = np.flatnonzero((number >= 0) & (row[:m] == row[n - 1 : n - 1 + m]))
                flat[row[ok] * np.int64(self.size) + number[ok]] = 1
        return out

    def familiar(self, data: np.ndarray, offsets: np.ndarray, usual: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Share of each text's distinct longest n-grams, those of letters and spaces, that are usual in the language at[text]; `DOUBT` more count as usual."""
        n, kinds, out = len(self.tables), self.base ** len(self.tables), np.ones(len(offsets) - 1)
        step = max(1, (1 << 23) // max(1, self.size))
        for first, last in pieces(offsets, STRETCH):
            for a in range(first, last, step):
                b = min(last, a + step)
                seen, strange = np.zeros((b - a, self.size), dtype=bool), []
                flat = seen.reshape(-1)
                for part, ends in _stretches(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], n):
                    low = LOWER[part]
                    whole = ((low >= 97) & (low <= 122)) | (low >= 128) | (low == 32)
                    whole = np.logical_and.reduce([whole[j : len(whole) - n + 1 + j] for j in range(n)]) if len(whole) >= n else whole[:0]
                    value, row = _grams(self.code[low], ends, n, self.base, whole)
                    number = self.tables[-1].numbers(value)
                    ok = number >= 0
                    flat[row[ok] * np.int64(self.size) + number[ok]] = True
                    strange.append(np.unique(row[~ok] * kinds + value[~ok]))
                unknown = np.bincount(np.unique(np.concatenate(strange)) // kinds, minlength=b - a) if strange else np.zeros(b - a)
                known, every = (seen & usual[at[a:b]]).sum(axis=1), seen.sum(axis=1) + unknown
                out[a:b] = (known + DOUBT) / (every + DOUBT)
        return out


def _stretches(data: np.ndarray, offsets: np.ndarray, n: int):
    """(bytes, offsets) of stretches of bounded length that together hold each n-gram of the texts; texts keep their numbers."""
    for low in range(0, len(data), STRETCH):
        high = min(len(data), low + STRETCH + n - 1)
        yield data[low:high], np.clip(offsets - low, 0, high - low)


def _grams(coded: np.ndarray, offsets: np.ndarray, n: int, base: int, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(number of each n-gram inside a text, its text); only of those wanted, if given."""
    m = len(coded) - n + 1
    row = np.repeat(np.arange(len(offsets) - 1, dtype=np.int64), np.diff(offsets))
    if m <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    value = coded[:m].astype(np.int64)
    for j in range(1, n):
        value = value * base + coded[j : j + m]
    same = row[:m] == row[n - 1 : n - 1 + m]
    if wanted is not None:
        same &= wanted
    return value[same], row[:m][same]


@dataclass
class Model:
    languages: list[str]
    grams: Grams
    weights: np.ndarray
    bias: np.ndarray
    heard: Grams | None = None
    usual: np.ndarray | None = None
    least: np.ndarray | None = None

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Ridge regression outputs, texts by languages; +1 for, -1 against."""
        out = np.zeros((len(offsets) - 1, len(self.languages)))
        step = max(1, (1 << 22) // max(1, self.grams.size))
        for first, last in pieces(offsets, STRETCH):
            for a in range(first, last, step):
                b = min(last, a + step)
                at = offsets[a : b + 1]
                seen = self.grams.presence(data[at[0] : at[-1]], at - at[0])
                norm = np.sqrt(np.maximum(seen.sum(axis=1, keepdims=True), 1))
                out[a:b] = seen @ self.weights / norm
        return out + self.bias


def _least_familiar(shares: np.ndarray) -> float:
    """Under what share a text doesn't fit a language with labelled texts of these shares.

    That is at three times the strange n-grams of the worst hundredth, a tenth
    of all at least, or at half the usual ones if that asks for more. Few texts
    say little of a language, so they bound it less.
    """
    worst = np.quantile(shares, 0.01, method="lower") if len(shares) else 0.0
    return min(0.9, max(1 - 3 * (1 - worst), worst / 2)) * len(shares) / (len(shares) + 4)


def _familiarity(texts: list[str], labels_at: np.ndarray, scores: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> tuple[Grams, np.ndarray, np.ndarray]:
    """(n-grams of the texts, languages by n-grams that are usual, the least share of each language).

    Usual in a language: in any of its texts, or common (in over `COMMON` of
    the texts) in some language, as quotations and notices are. Wrong labels
    thus don't make the language of their texts a learned one. For the least
    shares every text is held against the other ones.
    """
    distinct = sorted(set(zip(labels_at.tolist(), texts, strict=True)))
    at, n = np.array([k for k, _ in distinct]), labels_at.max() + 1
    data, offsets = column(pa.array([t for _, t in distinct], type=pa.large_string()))
    heard = Grams.of(data, offsets)
    counts = np.zeros((n, heard.size), dtype=np.int32)
    for a in range(0, len(distinct), 64):
        b = min(a + 64, len(distinct))
        seen = heard.presence(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
        for k in np.unique(at[a:b]):
            counts[k] += seen[at[a:b] == k].sum(axis=0).astype(np.int32)
    # one text is never common
    common = ((counts > 1) & (counts > COMMON * np.bincount(at)[:, None])).any(axis=0)
    best = scores(data, offsets).argmax(axis=1)
    shares = heard.familiar(data, offsets, (counts > 1) | common, best)
    return heard, (counts > 0) | common, np.array([_least_familiar(shares[best == k]) for k in range(n)])


def train(texts: list[str], labels: list[str], landmarks: int = 48, ridge: float = 0.1, seed: int = 7) -> Model:
    """landmarks: texts a language whose n-grams span the kernel; fewer of each, one at least, from 64 languages on."""
    languages = sorted(set(labels))
    landmarks = min(landmarks, max(1, 64 * landmarks // len(languages)))
    labels_at = np.array([languages.index(x) for x in labels])
    rng = np.random.default_rng(seed)
    marks = np.concatenate([rng.permutation(np.flatnonzero(labels_at == k))[:landmarks] for k in range(len(languages))])
    data, offsets = column(pa.array([texts[i] for i in marks]))
    grams = Grams.of(data, offsets)
    seen = grams.presence(data, offsets).astype(np.float64)
    scaled = seen / np.sqrt(np.maximum(seen.sum(axis=1, keepdims=True), 1))
    values, vectors = np.linalg.eigh(scaled @ scaled.T)
    keep = values > max(1e-8 * values.max(), 1e-12)
    root = vectors[:, keep] / np.sqrt(values[keep])
    fold = scaled.T @ root
    mapped = []
    for a in range(0, len(texts), 64):
        data, offsets = column(pa.array(texts[a : a + 64]))
        x = grams.presence(data, offsets)
        mapped.append(x @ fold / np.sqrt(np.maximum(x.sum(axis=1, keepdims=True), 1)))
    phi = np.concatenate(mapped)
    target = np.where(labels_at[:, None] == np.arange(len(languages)), 1.0, -1.0)
    mean, bias = phi.mean(axis=0), target.mean(axis=0)
    centred = phi - mean
    coef = np.linalg.solve(centred.T @ centred + ridge * np.eye(phi.shape[1]), centred.T @ (target - bias))
    model = Model(languages, grams, (fold @ coef).astype(np.float32), bias - mean @ coef)
    model.heard, model.usual, model.least = _familiarity(texts, labels_at, model.scores)
    return model


def fit(docs: DataFrame, per_language: int = 300, languages: int = 64, most_chars: int = 8192) -> Model | None:
    """A model from labelled rows that aren't held out; None without any.

    All languages are learned. The sample: up to `per_language` texts of each
    in the order of a hash of identifier and text; from `languages` on, the
    more there are the fewer texts each gives, one at least. A text of more than
    `most_chars` characters gives that many from its middle, so the sample is
    bounded in bytes as well; scoring reads whole texts. Rows without an
    identifier count as not held out. Rows that repeat an identifier are texts
    of their own, and one text may have labels that conflict.
    """
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~crc_held_out("doc_id"))
    counts = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    if not counts:
        return None
    per_language = min(per_language, max(1, per_language * languages // len(counts)))
    share = F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, (1.3 * per_language + 30) / n))])
    luck = F.pmod(F.xxhash64("doc_id", "text", F.lit(11)), F.lit(1_000_003)) / F.lit(1_000_003.0)
    size = F.length("text")
    passage = F.when(size > most_chars, F.substring("text", ((size - most_chars) / 2).cast("int") + 1, F.lit(most_chars))).otherwise(F.col("text"))
    near = rows.select(passage.alias("text"), "lang", luck.alias("luck")).where(F.col("luck") < F.element_at(share, F.col("lang")))
    first = near.withColumn("nth", F.row_number().over(W.partitionBy("lang").orderBy("luck", F.xxhash64("text")))).where(F.col("nth") <= per_language)
    sample = sorted((r["lang"], r["text"]) for r in first.select("text", "lang").collect())
    return train([t for _, t in sample], [k for k, _ in sample])


def identify(docs: DataFrame, model: Model | None, reject: bool = False) -> DataFrame:
    """docs with lang_pred and score (0 to 1); lang, source and identifiers are not used.

    Texts that are null, empty or without a letter get "und" and 0, and so does
    every text when nothing was learned. Texts of letters without a known
    n-gram get the most frequent language. With reject, texts whose n-grams are
    stranger to the model than the labelled texts of their language get "und"
    and 0 as well: the outputs of a text always sum to 2 - L over L languages,
    so its score is 1 / L or more and can't tell. Clashing columns of docs keep
    their names; the new ones get a leading underscore.
    """
    pred, score, lettered = fresh(docs, "lang_pred", "score", "has_letter")
    names, text_at = [*docs.columns, pred, score], docs.columns.index("text")
    source = docs.withColumn(lettered, F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)))

    def run(batches):
        np.seterr(over="ignore")
        for batch in slices(batches, text_at, 1 << 22):
            letters = batch.column(batch.num_columns - 1).to_numpy(zero_copy_only=False).astype(bool)
            if model is None:
                best, value = np.full(batch.num_rows, UNKNOWN, dtype=object), np.zeros(batch.num_rows)
            else:
                data, offsets = column(batch.column(text_at))
                out = model.scores(data, offsets)
                at = out.argmax(axis=1)
                if reject:
                    letters &= model.heard.familiar(data, offsets, model.usual, at) >= model.least[at]
                best = np.where(letters, np.array(model.languages, dtype=object)[at], UNKNOWN)
                value = np.where(letters, np.clip((out[np.arange(len(at)), at] + 1) / 2, 0, 1), 0.0)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(best, type=pa.string()), pa.array(value, type=pa.float64())], names=names)

    schema = docs.limit(0).withColumn(pred, F.lit("").cast("string")).withColumn(score, F.lit(0.0)).schema
    return map_arrow(source, run, schema)


def drop_unreadable(docs: DataFrame, model: Model | None, least: float = 0.05) -> DataFrame:
    """The rows of docs whose text has a language: neither "und", being letterless or strange to the model, nor scored under `least`.

    A score can be under `least` only with more than 1 / least languages.
    Nothing learned: all lettered rows stay.
    """
    pred, score = fresh(docs, "lang_pred", "score")
    if model is None:
        return docs.where(F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)))
    return identify(docs, model, reject=True).where((F.col(pred) != UNKNOWN) & (F.col(score) >= least)).select(*docs.columns)
