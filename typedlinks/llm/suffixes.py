"""Suffix-array dedup: two-stage suffix sorting of contested stretches, then adjacent common prefixes."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_key, text_or_empty, written
from .repeats import BYTES, covered, distinct_texts, repeated_windows


def two_stage_order(contents: list[bytes], depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes of all ``contents``, each closed by an end mark below every byte, in order up to ``depth`` bytes.

    Returns the places in the joined contents (each followed by its end mark) and the joined symbols (0: end mark,
    else the byte plus 1). Suffixes smaller than their successors are sorted as they are, by their next ``depth`` bytes;
    each larger one is then put at the next free place of its first symbol's bucket while the order is scanned from the
    left, since its successor comes before it. Suffixes that agree on ``depth`` bytes may come in any order.
    """
    joined = b"\x00".join(contents) + b"\x00"
    symbol = np.frombuffer(joined, dtype=np.uint8).astype(np.int32) + 1
    ends = np.cumsum([len(c) + 1 for c in contents]) - 1
    symbol[ends] = 0
    n = len(symbol)
    rise = np.zeros(n, dtype=np.int8)  # 1: smaller than its successor, -1: larger
    rise[:-1] = np.sign(symbol[1:] - symbol[:-1])
    rise[ends] = 1  # an end mark is least of all and sorted directly
    settled = np.flatnonzero(rise != 0)
    small = rise[settled[np.searchsorted(settled, np.arange(n))]] > 0
    stop = ends[np.searchsorted(ends, np.arange(n))]
    direct = np.flatnonzero(small & (symbol > 0))
    key = {int(i): joined[i : min(i + depth, e)] for i, e in zip(direct.tolist(), stop[direct].tolist(), strict=True)}
    direct = sorted(key, key=key.__getitem__)
    order = np.full(n, -1, dtype=np.int64)
    counts = np.bincount(symbol, minlength=257)
    tail = np.cumsum(counts)
    head = (tail - counts).tolist()
    order[: len(ends)] = ends
    # in its bucket a suffix that is smaller than its successor comes after those that are larger
    by_symbol = symbol[direct] if direct else np.zeros(0, dtype=np.int32)
    own = np.bincount(by_symbol, minlength=257)
    first = np.cumsum(own) - own
    at = tail[by_symbol] - own[by_symbol] + np.arange(len(direct)) - first[by_symbol]
    order[at] = direct
    out, sym, is_small = order.tolist(), symbol.tolist(), small.tolist()
    for k in range(n):
        j = out[k] - 1
        if j >= 0 and not is_small[j]:
            s = sym[j]
            out[head[s]] = j
            head[s] += 1
    return np.array(out), symbol


def windows_seen_twice(contents: list[bytes], counts: list[int], window: int = BYTES.window) -> list[np.ndarray]:
    """For each content, which of its first ``counts`` windows occur more than once among all contents.

    Suffixes that start with a window, in order; neighbours whose common prefix reaches the window's length hold it.
    """
    order, _ = two_stage_order(contents, window)
    joined = b"\x00".join(contents) + b"\x00"
    starts = np.cumsum([0] + [len(c) + 1 for c in contents[:-1]])
    opens = np.zeros(len(joined), dtype=bool)
    for s, k in zip(starts.tolist(), counts, strict=True):
        opens[s : s + k] = True
    ranked = order[opens[order]].tolist()
    hit = np.zeros(len(joined), dtype=bool)
    last, body = -1, b""
    for i in ranked:
        own = joined[i : i + window]
        if own == body:
            hit[i] = hit[last] = True
        last, body = i, own
    return [hit[s : s + k] for s, k in zip(starts.tolist(), counts, strict=True)]


def without_repeats(docs: DataFrame) -> DataFrame:
    """(h1, h2, n_bytes, n_removed, n_spans, kept_sha256) for each distinct text of ``docs``."""
    texts = distinct_texts(docs)
    marks = repeated_windows(texts, BYTES, windows_seen_twice)

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for h1, h2, text, own in zip(batch["h1"], batch["h2"], batch["text"], batch["marks"], strict=True):
                data = text.encode("utf-8", "surrogatepass")
                a, b = covered(own, BYTES.window, len(data)) if own is not None else ((), ())
                sha, at = hashlib.sha256(), 0
                for x, y in zip(a, b, strict=True):
                    sha.update(data[at:x])
                    at = y
                sha.update(data[at:])
                out.append((h1, h2, len(data), int(sum(b) - sum(a)), len(a), sha.hexdigest()))
            yield pd.DataFrame(out, columns=["h1", "h2", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return written(texts.join(marks, ["h1", "h2"], "left").select("h1", "h2", "text", "marks").mapInPandas(cut, "h1 long, h2 long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"), "kept")


def suffix_digest(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 of every row.

    Each byte covered by a 400-byte string that starts in two places of the corpus goes, in all of them. Null texts are
    empty; equal texts of 400 bytes or more vanish whole; repeated rows repeat the text. An empty table gives no rows.
    """
    h1, h2 = text_key(text_or_empty())
    rows = docs.select("doc_id", h1.alias("h1"), h2.alias("h2"))
    return rows.join(without_repeats(docs), ["h1", "h2"]).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
