"""Substring dedup by repeated-phrase automata over word sequences."""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from .common import text_key, text_or_empty, written
from .repeats import WORDS, covered, distinct_texts, repeated_windows


def passages(sequences: list[tuple[int, ...]], counts: list[int], window: int) -> set[tuple[int, ...]]:
    """Confirmed passages: maximal runs of windows that occur more than once among all ``sequences``, word for word."""
    seen = Counter(s[k : k + window] for s, n in zip(sequences, counts, strict=True) for k in range(n))
    out = set()
    for s, n in zip(sequences, counts, strict=True):
        begin = None
        for k in range(n + 1):
            if k < n and seen[s[k : k + window]] > 1:
                begin = k if begin is None else begin
            elif begin is not None:
                out.add(s[begin : k - 1 + window])
                begin = None
    return out


def located(contents: list[bytes], counts: list[int], window: int = WORDS.window) -> list[np.ndarray]:
    """For each content, which of its windows lie in an occurrence of a confirmed passage.

    The shard's passages are compiled into one Aho-Corasick automaton over word numbers, and every content of the shard
    is streamed through it.
    """
    import ahocorasick

    numbers: dict[bytes, int] = {}
    sequences = [tuple(numbers.setdefault(w, len(numbers)) for w in c.split(b" ")) for c in contents]
    automaton = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
    for p in passages(sequences, counts, window):
        automaton.add_word(p, len(p))
    hits = [np.zeros(n, dtype=bool) for n in counts]
    if len(automaton):
        automaton.make_automaton()
        for s, hit in zip(sequences, hits, strict=True):
            for end, size in automaton.iter(s):
                hit[end + 1 - size : end + 2 - window] = True
    return hits


def without_passages(docs: DataFrame) -> DataFrame:
    """(h1, h2, n_words, n_removed, kept_sha256) for each distinct text of ``docs``."""
    texts = distinct_texts(docs)
    marks = repeated_windows(texts, WORDS, located)

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for h1, h2, text, own in zip(batch["h1"], batch["h2"], batch["text"], batch["marks"], strict=True):
                words = text.encode("utf-8", "surrogatepass").split()
                a, b = covered(own, WORDS.window, len(words)) if own is not None else ((), ())
                kept, at = [], 0
                for x, y in zip(a, b, strict=True):
                    kept += words[at:x]
                    at = y
                kept += words[at:]
                out.append((h1, h2, len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()))
            yield pd.DataFrame(out, columns=["h1", "h2", "n_words", "n_removed", "kept_sha256"])

    return written(texts.join(marks, ["h1", "h2"], "left").select("h1", "h2", "text", "marks").mapInPandas(cut, "h1 long, h2 long, n_words long, n_removed long, kept_sha256 string"), "kept")


def phrase_digest(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed and kept_sha256 of every row.

    Each word covered by a sequence of 35 words that starts in two places of the corpus goes, in all of them. Words are
    runs of characters other than space and U+0009 to U+000D. Null texts have no words; equal texts of 35 words or more
    vanish whole; repeated rows repeat the text. An empty table gives no rows.
    """
    h1, h2 = text_key(text_or_empty())
    rows = docs.select("doc_id", h1.alias("h1"), h2.alias("h2"))
    return rows.join(without_passages(docs), ["h1", "h2"]).select("doc_id", "n_words", "n_removed", "kept_sha256")
