"""Language identification: multinomial naive Bayes over hashed character n-grams."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import with_answers

UNKNOWN = "und"
#: Characters that are scored at a time; a longer text is scored in pieces.
CHUNK = 1 << 20
_letters: list[np.ndarray] = []


def letter_table() -> np.ndarray:
    """For each code point, itself if a letter and else a space. Made once in a process."""
    if not _letters:
        table = np.full(0x110000, 32, dtype=np.uint32)
        codes = np.fromiter((i for i in range(0x110000) if chr(i).isalpha()), dtype=np.uint32)
        table[codes] = codes
        _letters.append(table)
    return _letters[0]


@dataclass(frozen=True)
class Hashing:
    """n-gram lengths and 2**bits buckets for each; the last bucket of all takes what doesn't count."""

    orders: tuple[int, ...] = (2, 3)
    bits: int = 16

    @property
    def buckets(self) -> int:
        return len(self.orders) * (1 << self.bits) + 1

    def grams(self, texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """For each n-gram length, the bucket of each position of ``texts`` set one after another, and where each starts.

        ``texts`` come from ``pieces``. All but letters is a space; n-grams that begin with two spaces don't count, nor
        do those that begin in the last places of a piece, which the next piece repeats.
        """
        starts = np.cumsum([0] + [len(t) for t in texts[:-1]])
        codes = letter_table()[np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)]
        ends = np.append(starts[1:], len(codes))
        for i, n in enumerate(self.orders):
            h = np.zeros(len(codes) - n + 1, dtype=np.uint32)
            for j in range(n):
                h = (h ^ codes[j : len(codes) - n + 1 + j]) * np.uint32(0x9E3779B1)
                h ^= h >> np.uint32(15)
            at = np.full(len(codes), self.buckets - 1, dtype=np.int64)
            at[: len(h)] = (h >> np.uint32(32 - self.bits)).astype(np.int64) + i * (1 << self.bits)
            blank = codes == 32
            at[:-1][blank[:-1] & blank[1:]] = self.buckets - 1
            for j in range(1, max(self.orders)):
                at[ends - j] = self.buckets - 1
            yield at, starts


def pieces(texts: list[str | None], longest: int = 3) -> Iterator[tuple[list[int], list[str]]]:
    """Lower-cased texts between spaces, with their places, in lots of about CHUNK characters.

    A long text comes in pieces that overlap by what an n-gram of ``longest`` characters needs, so each n-gram begins
    in one piece, before its last ``longest`` - 1 characters, wherever the text is cut.
    """
    at, lot, size = [], [], 0
    for i, t in enumerate(texts):
        if not t:
            continue
        low = f" {t.lower()}" + " " * (longest - 1)
        for k in range(0, len(low) - longest + 1, CHUNK):
            at.append(i)
            lot.append(low[k : k + CHUNK + longest - 1])
            size += len(lot[-1])
            if size >= CHUNK:
                yield at, lot
                at, lot, size = [], [], 0
    if lot:
        yield at, lot


def has_letter(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


@dataclass(frozen=True)
class Model:
    langs: list[str]
    prior: np.ndarray  # log, by language
    table: np.ndarray  # log-probability, language x bucket; 0 in the last bucket
    hashing: Hashing

    def scores(self, texts: list[str | None]) -> np.ndarray:
        out = np.tile(self.prior, (len(texts), 1))
        for at, lot in pieces(texts, max(self.hashing.orders)):
            for buckets, starts in self.hashing.grams(lot):
                for k in range(len(self.langs)):
                    np.add.at(out[:, k], at, np.add.reduceat(self.table[k].take(buckets), starts, dtype=np.float64))
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        if not self.langs:
            return [UNKNOWN] * len(texts), np.zeros(len(texts))
        raw = self.scores(texts)
        best = raw.argmax(axis=1)
        share = 1.0 / np.exp(raw - raw.max(axis=1, keepdims=True)).sum(axis=1)
        known = np.fromiter(map(has_letter, texts), dtype=bool, count=len(texts))
        return [self.langs[b] if k else UNKNOWN for b, k in zip(best, known, strict=True)], np.where(known, share, 0.0)


def held_out(id_col: str = "doc_id") -> Column:
    """Rows that training never sees: CRC-32 of the id as text leaves 2 modulo 4. A null id isn't held out."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, rows_per_lang: int = 4000, hashing: Hashing = Hashing(), smooth: float = 0.5, seed: int = 42) -> Model:
    """Fits on text and lang of labelled rows that aren't held out.

    At most about ``rows_per_lang`` rows of a language are read for n-gram counts: a seeded hash of the id picks them at
    the rate that its row count allows (priors come from all rows). Rows with a null text, language or id teach nothing.
    The driver gets one row for each language and one for each language and bucket in use.
    """
    usable = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).select("doc_id", "text", "lang")
    counts = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    langs = sorted(counts)
    if not langs:
        return Model([], np.zeros(0), np.zeros((0, hashing.buckets)), hashing)
    most = F.create_map(*(F.lit(x) for g in langs for x in (g, min((1 << 63) - 1, (rows_per_lang << 63) // counts[g]))))
    sample = usable.filter(F.shiftrightunsigned(F.xxhash64(F.lit(seed), "doc_id"), 1) <= most[F.col("lang")]).select("text", "lang")

    def tally(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, texts in batch.groupby("lang")["text"]:
                own = sums.setdefault(lang, np.zeros(hashing.buckets, dtype=np.int64))
                for _, lot in pieces(list(texts), max(hashing.orders)):
                    for buckets, _ in hashing.grams(lot):
                        own += np.bincount(buckets, minlength=hashing.buckets)
        for lang, own in sums.items():
            used = np.flatnonzero(own)
            yield pd.DataFrame({"lang": lang, "bucket": used, "n": own[used]})

    grams = sample.mapInPandas(tally, "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()
    seen = np.zeros((len(langs), hashing.buckets))
    seen[grams["lang"].map({g: i for i, g in enumerate(langs)}).to_numpy(int), grams["bucket"].to_numpy(int)] = grams["n"]
    table = np.zeros_like(seen, dtype=np.float32)
    for i in range(len(hashing.orders)):
        part = slice(i << hashing.bits, (i + 1) << hashing.bits)
        own = seen[:, part] + smooth
        table[:, part] = np.log(own / own.sum(axis=1, keepdims=True))
    prior = np.array([counts[g] for g in langs], dtype=float)
    return Model(langs, np.log(prior / prior.sum()), table, hashing)


def identified(docs: DataFrame, model: Model, keep_text: bool = True) -> DataFrame:
    """``docs`` (its text only if kept) with ``lang_pred`` and ``score``, the posterior probability of that language.

    Only the whole text counts. A text that is null or has no letter is ``und`` with score 0; ties go to the first
    language by name; equal texts get equal answers; an empty table stays empty. Columns of these names are replaced.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # languages x buckets of 4 bytes: a bound fixed by Hashing
    return with_answers(docs, "text", {"lang_pred": "string", "score": "double"}, lambda texts: shared.value.predict(texts), keep_text)


def language_digest(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every row."""
    rows = docs.select("doc_id", "text", "lang")
    model = fit(rows)
    return identified(rows.select("doc_id", held_out().alias("held_out"), "text"), model, keep_text=False)


def accepted(docs: DataFrame, least: float = 0.5) -> DataFrame:
    """Rows of ``docs`` whose language is told with a score of ``least`` or more; others, ``und`` among them, go.

    Columns and rows stay as they were; the text goes through the workers, nothing is shuffled.
    """
    model = fit(docs)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("boolean")
    def keeps(text: pd.Series) -> pd.Series:
        lang, score = shared.value.predict([t if isinstance(t, str) else None for t in text])
        return pd.Series(np.array([g != UNKNOWN for g in lang], dtype=bool) & (score >= least), index=text.index)

    return docs.filter(keeps("text"))
