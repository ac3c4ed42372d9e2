"""Repeated passages by seed and extend over winnowed anchors.

A window of ``length`` words is repeated if its word sequence starts at two places or more of the
whole table. Of each window's 8-word seeds the one with the least hash (the rightmost of
equals) is its anchor, so equal windows share their anchor's text and its place in them.

1. Anchors that occur once seed nothing; their windows are dropped.
2. An anchor that recurs is extended both ways: the windows that have it as their anchor form a
   run. Runs of one anchor that are alike as a whole are repeated as a whole.
3. Where runs of an anchor differ (matches end there), one run of each kind is opened into its
   windows, and windows are matched one by one.

The words that repeated windows cover are the maximal repeats of at least ``length`` words.
No pair of occurrences is ever made: matches are counts by hash, added up before each shuffle,
and only documents that hold a repeated anchor are moved. Anchors have hashes of 64 bits; runs and
windows, which are matched beside their anchor, of 128.

Cases: a null, empty or short text has no windows; a window may repeat within its document,
overlapping itself; repeated rows are each other's copies; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BLANK, near_semi, small_batches, stage, tidied, word_count
from .wordkernel import Words, gram_hashes, mix64, signed, word_chunks

LENGTH = 35
SEED = 8


def sliding_rightmost_min(h: np.ndarray, width: int) -> np.ndarray:
    """Index of the least of each ``width`` consecutive values, the rightmost of equals, by
    doubling spans; the last width - 1 entries are no whole window."""
    n = len(h)
    best = np.arange(n)

    def join(a: np.ndarray, shift: int) -> np.ndarray:
        b = np.append(a[shift:], np.full(min(shift, n), n - 1 if n else 0))[:n]
        return np.where(h[b] <= h[a], b, a)

    span = 1
    while span * 2 <= width:
        best = join(best, span)
        span *= 2
    return join(best, width - span) if width > span else best


class Runs:
    """Runs of windows that share an anchor, of a chunk of documents."""

    def __init__(self, w: Words, length: int, seed: int):
        n = len(w.starts)
        whole = np.flatnonzero(w.inside(length))
        self.grams = gram_hashes(w.hashes, length)
        seeds = gram_hashes(w.hashes, seed)
        anchor = sliding_rightmost_min(seeds, length - seed + 1)[whole] if n else whole
        doc = np.repeat(np.arange(len(w.first) - 1), np.diff(w.first))
        head = np.ones(len(whole), dtype=bool)
        head[1:] = (anchor[1:] != anchor[:-1]) | (doc[whole[1:]] != doc[whole[:-1]])
        at = np.flatnonzero(head)
        self.start = whole[at]
        self.size = np.diff(np.append(at, len(whole)))
        self.doc = doc[self.start] if n else self.start
        self.anchor = seeds[anchor[at]] if n else np.zeros(0, dtype=np.uint64)
        self.local = self.start - w.first[self.doc] if n else self.start
        g = mix64(self.grams[whole]) if n else self.grams
        total = np.add.reduceat(g * (np.arange(len(whole)).astype(np.uint64) - np.repeat(at, self.size).astype(np.uint64) + np.uint64(1)), at) if len(at) else np.zeros(0, dtype=np.uint64)
        lead = (anchor[at] - self.start).astype(np.uint64) if n else total
        self.kind = mix64(total + lead * np.uint64(0x9E3779B97F4A7C15) + self.size.astype(np.uint64))


def _tally(*cols: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Distinct tuples and how often each occurs."""
    if not len(cols[0]):
        return list(cols), np.zeros(0, dtype=np.int64)
    order = np.lexsort(cols[::-1])
    s = [c[order] for c in cols]
    new = np.ones(len(order), dtype=bool)
    new[1:] = np.any([c[1:] != c[:-1] for c in s], axis=0)
    at = np.flatnonzero(new)
    return [c[at] for c in s], np.diff(np.append(at, len(order)))


def _each_chunk(schema: pa.Schema, work: Callable, length: int, seed: int) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, w in word_chunks(batch.column(batch.schema.get_field_index("_text"))):
                cols = work(batch.slice(a, b - a), w, Runs(w, length, seed))
                if len(cols[0]):
                    yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

    return tidied(run)


def _rows(batch: pa.RecordBatch) -> np.ndarray:
    return batch.column(batch.schema.get_field_index("_row")).to_numpy()


def repeated_spans(docs: DataFrame, length: int = LENGTH, seed: int = SEED) -> DataFrame:
    """docs: (_row, _text). Gives _row and its spans: (at, n) says that the n windows from word
    ``at`` on are repeated."""
    first = pa.schema([("anchor", pa.int64()), ("_row", pa.int64()), ("n", pa.int64())])

    def seeds(batch, w, runs):
        (anchor, doc), n = _tally(signed(runs.anchor), runs.doc)
        return anchor, _rows(batch)[doc], n

    anchors = stage(docs.mapInArrow(_each_chunk(first, seeds, length, seed), "anchor long, _row long, n long"), "anchors")
    again = anchors.groupBy("anchor").agg(F.sum("n").alias("n")).where("n > 1").select("anchor")
    by_doc = stage(anchors.join(again, "anchor").groupBy("_row").agg(F.collect_set("anchor").alias("_anchors")), "anchored")

    second = pa.schema([("anchor", pa.int64()), ("kind", pa.int64()), ("_row", pa.int64()), ("at", pa.int64()), ("n", pa.int64())])

    def extend(batch, w, runs):
        lists = batch.column(batch.schema.get_field_index("_anchors"))
        flat, off = lists.flatten().to_numpy(), lists.offsets.to_numpy()
        owner = np.repeat(np.arange(len(lists)), np.diff(off))
        ok = _member(runs.doc, signed(runs.anchor), owner, flat)
        return signed(runs.anchor)[ok], signed(runs.kind)[ok], _rows(batch)[runs.doc[ok]], runs.local[ok], runs.size[ok]

    moved = near_semi(docs, by_doc, "_row").join(by_doc, "_row")
    runs = stage(moved.mapInArrow(_each_chunk(second, extend, length, seed), "anchor long, kind long, _row long, at long, n long"), "runs")
    kinds = runs.groupBy("anchor", "kind").agg(F.count(F.lit(1)).alias("m"), F.min(F.struct("_row", "at")).alias("one"))
    kinds = stage(kinds, "run-kinds")
    whole = runs.join(kinds.where("m > 1").select("anchor", "kind"), ["anchor", "kind"], "left_semi").select("_row", "at", "n")

    split = kinds.groupBy("anchor").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("anchor")
    opened = kinds.join(split, "anchor", "left_semi").select(F.col("one._row").alias("_row"), F.struct(F.col("one.at").alias("at"), F.col("m").alias("m")).alias("o"))
    opened = stage(opened.groupBy("_row").agg(F.collect_set("o").alias("_open")), "opened")
    third = pa.schema([("anchor", pa.int64()), ("gram", pa.int64()), ("m", pa.int64()), ("_row", pa.int64()), ("at", pa.int64())])

    def windows(batch, w, runs):
        lists = batch.column(batch.schema.get_field_index("_open"))
        flat, off = lists.flatten(), lists.offsets.to_numpy()
        owner = np.repeat(np.arange(len(lists)), np.diff(off))
        at, m = flat.field("at").to_numpy(), flat.field("m").to_numpy()
        order = np.lexsort((at, owner))
        place = _place(owner[order], at[order], runs.doc, runs.local)
        hit = np.flatnonzero(place >= 0)
        size = runs.size[hit]
        step = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        return np.repeat(signed(runs.anchor)[hit], size), signed(runs.grams)[np.repeat(runs.start[hit], size) + step], np.repeat(m[order][place[hit]], size), np.repeat(_rows(batch)[runs.doc[hit]], size), np.repeat(runs.local[hit], size) + step

    moved = near_semi(docs, opened, "_row").join(opened, "_row")
    grams = stage(moved.mapInArrow(_each_chunk(third, windows, length, seed), "anchor long, gram long, m long, _row long, at long"), "grams")
    # equal windows have equal anchors, so both hashes must agree: 128 bits
    twice = grams.groupBy("anchor", "gram").agg(F.sum("m").alias("m")).where("m > 1").select("anchor", "gram")
    # windows of a run that recurs as a whole are in ``whole`` already
    single = grams.where("m = 1").join(twice, ["anchor", "gram"], "left_semi").select("_row", "at", F.lit(1).cast("long").alias("n"))
    return whole.unionByName(single).groupBy("_row").agg(F.collect_set(F.struct("at", "n")).alias("_spans"))


def _member(doc: np.ndarray, value: np.ndarray, owner: np.ndarray, flat: np.ndarray) -> np.ndarray:
    """Whether each (doc, value) is among the (owner, flat)."""
    order = np.lexsort((flat, owner))
    return _place(owner[order], flat[order], doc, value) >= 0


def _place(owner: np.ndarray, flat: np.ndarray, doc: np.ndarray, value: np.ndarray) -> np.ndarray:
    """Index of each (doc, value) in the sorted (owner, flat); -1 if it isn't there."""
    if not len(flat):
        return np.full(len(doc), -1)
    kinds, rank = np.unique(flat, return_inverse=True)
    at = np.minimum(np.searchsorted(kinds, value), len(kinds) - 1)
    key, want = owner * len(kinds) + rank, doc * len(kinds) + at
    pos = np.minimum(np.searchsorted(key, want), len(key) - 1)
    return np.where((kinds[at] == value) & (key[pos] == want), pos, -1)


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, seed: int = SEED, with_text: bool = False) -> DataFrame:
    """key, n_words, n_removed, kept_sha256 (and kept_text) of every row."""
    small_batches(docs.sparkSession)
    rows = docs.select(F.col(key).alias("_id"), F.col(text).alias("_text"), F.xxhash64(F.col(key), F.col(text)).alias("_row"))
    spans = stage(repeated_spans(rows.select("_row", "_text"), length, seed), "spans")
    tidy = F.regexp_replace(F.btrim(F.coalesce("_text", F.lit("")), F.lit(" \t\n\x0b\f\r")), f"[{BLANK}]+", " ")
    still = near_semi(rows, spans, "_row", anti=True).select(F.col("_id"), word_count(F.col("_text")).alias("n_words"), F.lit(0).cast("long").alias("n_removed"), F.sha2(tidy, 256).alias("kept_sha256"), *[tidy.alias("kept_text")] * with_text)
    id_type = rows.schema["_id"].dataType.simpleString()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(batch.schema.get_field_index("_spans"))
            ids = batch.column(batch.schema.get_field_index("_id"))
            for a, b, w in word_chunks(batch.column(batch.schema.get_field_index("_text"))):
                raw, n_words, removed, texts = w.data.tobytes(), [], [], []
                for d in range(b - a):
                    lo, hi = w.first[d], w.first[d + 1]
                    edge = np.zeros(hi - lo + 1, dtype=np.int64)
                    for s in lists[a + d].as_py() or ():
                        edge[s["at"]] += 1
                        edge[s["at"] + s["n"] - 1 + length] -= 1
                    keep = np.flatnonzero(np.cumsum(edge[:-1]) == 0) + lo
                    n_words.append(hi - lo)
                    removed.append(hi - lo - len(keep))
                    texts.append(b" ".join([raw[s:e] for s, e in zip(w.starts[keep].tolist(), w.ends[keep].tolist(), strict=True)]))
                cols = [ids.slice(a, b - a), pa.array(n_words, pa.int64()), pa.array(removed, pa.int64()), pa.array([hashlib.sha256(t).hexdigest() for t in texts])] + [pa.array([t.decode() for t in texts])] * with_text
                yield pa.RecordBatch.from_arrays(cols, names=["_id", "n_words", "n_removed", "kept_sha256"] + ["kept_text"] * with_text)

    moved = near_semi(rows, spans, "_row").join(spans, "_row", "left")
    done = moved.mapInArrow(tidied(cut), f"_id {id_type}, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text)
    return still.unionByName(done).withColumnRenamed("_id", key)
