"""Substring deduplication: seeds on winnowed anchors, extended both ways to maximal repeats.

Every window of WINDOW words has one anchor, the smallest hash among its runs of ANCHOR words, so equal windows always
have equal anchors. The windows of a document that share an anchor occurrence make up one segment: the anchor, extended
left and right as far as it stays the smallest. Documents meet on anchors in three aggregations, none of which
gathers a group in one task or pairs its members:

1. (anchor, segment) -> its first document. Occurrences elsewhere are repeats over their whole length.
2. anchor -> number of its distinct segments. If there is one, its first document repeats nothing there.
3. Where an anchor has several segments, matches extend to a part of them only. Each extension of the anchor by
   left and right words to a full window gets its first document: (anchor, window) -> first document.

What a document was first with comes back to it by its doc_id, so a passage in a third of all documents is never a
join key. A last pass takes overlapping repeated windows together as maximal spans and removes their words.

Defined results: a null or short text has no windows and is kept; rows that repeat a doc_id never count as earlier
than each other; a row with null doc_id neither removes nor loses words; an empty table gives no rows; only doc_id and
text are read. Windows count as equal when two independent 64-bit hashes agree.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import compress

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tupleforge.llm.common import WordBatch, in_batches, mix64, none_texts, run_hashes, span_hashes, text_batches

#: Words of a window, which is the least repeat that is removed.
WINDOW = 50
#: Words of an anchor; a window has WINDOW - ANCHOR + 1 candidates.
ANCHOR = 10
_AT_BITS = np.uint64(30)


def _sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """The minimum of values[i : i + width] for each i."""
    n = len(values) - width + 1
    padded = np.full(-(-len(values) // width) * width, np.iinfo(np.uint64).max, dtype=np.uint64)
    padded[: len(values)] = values
    blocks = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])


class Segments:
    """Segments of a batch: `doc` (index of its text), windows `first` to `last`, `anchor` hash and content `key`."""

    def __init__(self, words: WordBatch, window: int = WINDOW, anchor: int = ANCHOR):
        self.words, hashes = words, words.hashes
        doc_of = np.repeat(np.arange(len(words.first) - 1), np.diff(words.first))
        self.windows = run_hashes(hashes, window)
        if not len(self.windows):
            self.doc = self.first = self.last = np.empty(0, dtype=np.int64)
            self.anchor = self.key = np.empty(0, dtype=np.uint64)
            return
        grams = run_hashes(hashes, anchor)
        ranked = (grams >> _AT_BITS << _AT_BITS) | np.arange(len(grams), dtype=np.uint64)
        at = (_sliding_min(ranked, window - anchor + 1) & np.uint64((1 << 30) - 1)).astype(np.int64)
        whole = np.flatnonzero(doc_of[: len(self.windows)] == doc_of[window - 1 :])
        new = np.ones(len(whole), dtype=bool)
        new[1:] = at[whole[1:]] != at[whole[:-1]]
        begins = np.flatnonzero(new)
        self.first = whole[begins]
        self.last = whole[np.concatenate((begins[1:] - 1, [len(whole) - 1]))] if len(begins) else self.first
        self.doc, where = doc_of[self.first], at[self.first]
        self.anchor = mix64(grams[where] ^ np.uint64(0xA5A5A5A5A5A5A5A5))
        self.key = span_hashes(hashes, self.first, self.last + window) + mix64((where - self.first).astype(np.uint64))


def _as_long(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def _segment_rows(window: int, anchor: int):
    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in text_batches(batches):
            found = Segments(WordBatch(none_texts(part["text"])), window, anchor)
            ids = part["doc_id"].to_numpy(dtype=np.int64)
            yield pd.DataFrame({"anchor": _as_long(found.anchor), "key": _as_long(found.key), "doc_id": ids[found.doc]})

    return rows


def _listed(part: pd.DataFrame, column: str) -> np.ndarray:
    """Codes of (row, value) for the lists in a column, to look values up by row."""
    lists = [x if x is not None else () for x in part[column]]
    sizes = np.fromiter((len(x) for x in lists), dtype=np.int64, count=len(lists))
    values = np.concatenate([np.asarray(x, dtype=np.int64) for x in lists]) if sizes.sum() else np.empty(0, dtype=np.int64)
    return _coded(np.repeat(np.arange(len(lists)), sizes), values.view(np.uint64))


def _coded(row: np.ndarray, value: np.ndarray) -> np.ndarray:
    return mix64(value + mix64(row.astype(np.uint64) + np.uint64(1)))


def _spread(found: Segments, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For chosen segments, (index of segment, window) for every window in them."""
    counts = (found.last - found.first + 1)[which]
    segment = np.repeat(which, counts)
    offset = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    return segment, found.first[segment] + offset


def _window_rows(window: int, anchor: int):
    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in text_batches(batches):
            part = part[[bool(x is not None and len(x)) for x in part["shared"]]]
            if not len(part):
                continue
            found = Segments(WordBatch(none_texts(part["text"])), window, anchor)
            which = np.flatnonzero(np.isin(_coded(found.doc, found.key), _listed(part, "shared")))
            segment, at = _spread(found, which)
            ids = np.array([int(i) for i in part["doc_id"]], dtype=np.int64)
            yield pd.DataFrame({"anchor": _as_long(found.anchor[segment]), "win": _as_long(found.windows[at]), "doc_id": ids[found.doc[segment]]})

    return rows


def _cleaned(window: int, anchor: int):
    def clean(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in text_batches(batches):
            texts = none_texts(part["text"])
            words = WordBatch(texts)
            found = Segments(words, window, anchor)
            mine = _coded(found.doc, found.key)
            sole, shared = np.isin(mine, _listed(part, "sole")), np.isin(mine, _listed(part, "shared"))
            known = part["doc_id"].notna().to_numpy()
            repeated = np.flatnonzero(~sole & ~shared & known[found.doc])
            segment, at = _spread(found, np.flatnonzero(shared & ~sole))
            later = ~np.isin(_coded(found.doc[segment], found.windows[at]), _listed(part, "wins"))
            cover = np.zeros(len(words.hashes) + 1, dtype=np.int32)
            np.add.at(cover, found.first[repeated], 1)
            np.add.at(cover, found.last[repeated] + window, -1)
            np.add.at(cover, at[later], 1)
            np.add.at(cover, at[later] + window, -1)
            gone = np.cumsum(cover[:-1]) > 0
            out = []
            for i, text in enumerate(texts):
                lo, hi = words.first[i], words.first[i + 1]
                own = gone[lo:hi]
                removed = int(own.sum())
                pieces = b"" if text is None else text.encode("utf-8", "surrogatepass")
                kept = pieces.split() if not removed else list(compress(pieces.split(), ~own))
                edges = np.flatnonzero(np.diff(np.concatenate(([0], own.view(np.int8), [0])))) if removed else np.empty(0, dtype=np.int64)
                out.append((int(hi - lo), removed, b" ".join(kept).decode("utf-8", "surrogatepass"), edges.astype(np.int32)))
            result = pd.DataFrame(out, columns=["n_words", "n_removed", "kept_text", "edges"])
            result.insert(0, "doc_id", part["doc_id"].to_numpy())
            yield result

    return clean


def remove_repeats(docs: DataFrame, window: int = WINDOW, anchor: int = ANCHOR) -> DataFrame:
    """Per document: n_words, n_removed, the kept text, and `edges`, the bounds of its maximal repeated spans in words.

    A word goes if it lies in a window whose words also stand in a document with a smaller doc_id.
    """
    texts = in_batches(docs.select("doc_id", "text"))
    known = texts.filter("doc_id is not null")
    segments = known.mapInPandas(_segment_rows(window, anchor), "anchor long, key long, doc_id long")
    first = segments.groupBy("anchor", "key").agg(F.min("doc_id").alias("doc_id"))
    sole = first.groupBy("anchor").agg(F.count(F.lit(1)).alias("n"), F.min("key").alias("key"), F.min("doc_id").alias("doc_id")).filter("n = 1")
    firsts = first.select("doc_id", "key", F.lit(0).alias("sole")).union(sole.select("doc_id", "key", F.lit(1).alias("sole")))
    lists = firsts.groupBy("doc_id", "key").agg(F.max("sole").alias("sole")).groupBy("doc_id").agg(
        F.collect_list(F.expr("if(sole = 1, key, null)")).alias("sole"),
        F.collect_list(F.expr("if(sole = 0, key, null)")).alias("shared"),
    )
    with_lists = texts.join(lists, "doc_id", "left")
    # As text, as beside nulls pandas would round large ids; a filter here would keep the exchange of the texts from being reused.
    windows = with_lists.select(F.col("doc_id").cast("string").alias("doc_id"), "text", "shared").mapInPandas(_window_rows(window, anchor), "anchor long, win long, doc_id long")
    wins = windows.groupBy("anchor", "win").agg(F.min("doc_id").alias("doc_id")).groupBy("doc_id").agg(F.collect_list("win").alias("wins"))
    # A doc_id passes through Python as text: with nulls beside it, pandas would round large numbers.
    joined = with_lists.join(wins, "doc_id", "left").withColumn("doc_id", F.col("doc_id").cast("string"))
    cleaned = joined.mapInPandas(_cleaned(window, anchor), "doc_id string, n_words long, n_removed long, kept_text string, edges array<int>")
    return cleaned.withColumn("doc_id", F.col("doc_id").cast("long"))
