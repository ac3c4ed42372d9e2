"""Best-fit-decreasing packing of token sequences.

A document's ids are cut into full windows; the rest, shorter than a window, goes with other
documents' rests into the open window with the tightest remaining room, longest first. A
segment tree over the possible remainders finds that window in a logarithm of the window's
length. Rests are packed in groups of about GROUP_WINDOWS windows, the number of groups
following the corpus, so that any number of tasks can work and each holds a bounded part.

Cases: a null or empty text has the end id alone; an empty table packs nothing; repeated rows
are packed each; ties in length are ordered by identifier and start. Other columns are
ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from itertools import compress
from operator import not_

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_batches, stage, tidied
from .wordkernel import text_buffers

WINDOW = 2048
END_ID = 1
#: Marks that may follow a run of letters within a word.
MARKS = ".,;:!?|#$%&*"
MARK_BYTES = MARKS.encode()
GROUP_WINDOWS = 2000
#: Words whose ids a worker remembers, twice: when the newer half is full it becomes the older one,
#: so frequent words stay. A word takes about 200 bytes.
CACHE_WORDS = 100_000


class RoomTree:
    """Maximum-existence segment tree over remaining room 0..capacity: counts open windows by
    room and finds the smallest room that is at least a length."""

    def __init__(self, capacity: int):
        self.width = 1 << capacity.bit_length()
        self.has = [0] * (2 * self.width)

    def add(self, room: int, n: int) -> None:
        i = room + self.width
        while i:
            self.has[i] += n
            i >>= 1

    def tightest(self, length: int) -> int:
        """The smallest room >= length with an open window; -1 if there is none."""
        i = length + self.width
        if self.has[i]:
            return length
        while i > 1:
            if not i & 1 and self.has[i + 1]:
                i += 1
                while i < self.width:
                    i = 2 * i if self.has[2 * i] else 2 * i + 1
                return i - self.width
            i >>= 1
        return -1


def best_fit(lengths: np.ndarray, capacity: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """(window, offset) of each length, given in the order in which to place them."""
    tree, open_ = RoomTree(capacity), {}
    window, offset, n = np.zeros(len(lengths), dtype=np.int64), np.zeros(len(lengths), dtype=np.int64), 0
    for i, length in enumerate(lengths.tolist()):
        room = tree.tightest(length) if length < capacity else -1
        if room < 0:
            w, room, n = n, capacity, n + 1
        else:
            w = open_[room].pop()
            tree.add(room, -1)
        window[i], offset[i] = w, capacity - room
        if room > length:
            open_.setdefault(room - length, []).append(w)
            tree.add(room - length, 1)
    return window, offset


class WordEncoder:
    """Ids of whole texts as little-endian unsigned 32-bit bytes. The tokenizer splits at
    white space before anything else, so a text's ids are its words' ids one after another and
    each distinct word is encoded once."""

    def __init__(self, tokenizer: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # the task has one core
        from tokenizers import Tokenizer, normalizers, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(tokenizer)
        # lower-cased runs of Latin letters need neither the normalizer nor its regular expressions,
        # which take half the time: white space parts them
        self.plain = Tokenizer.from_file(tokenizer)
        self.plain.normalizer = normalizers.Sequence([])
        self.plain.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.proved = False
        self.known: dict[bytes, bytes] = {}
        self.older: dict[bytes, bytes] = {}
        self.parts: dict[str | bytes, bytes] = {}  # stems, and tails as bytes
        vocab = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocab.values()) + 1, dtype=bool)
        self.ends[[i for t, i in vocab.items() if t.endswith("</w>")]] = True

    def _encode(self, text: str, tokenizer=None) -> np.ndarray:
        return np.array((tokenizer or self.tokenizer).encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype="<u4")

    def _encode_letters(self, words: list[str]) -> np.ndarray:
        """Ids of lower-cased runs of Latin letters, by the plain form of the tokenizer once its ids
        have equalled the whole one's on a first list; a tokenizer that differs is used whole."""
        text = " ".join(words)
        if self.plain is None:
            return self._encode(text)
        ids = self._encode(text, self.plain)
        if not self.proved:
            whole = self._encode(text)
            if not np.array_equal(ids, whole):
                self.plain = None
                return whole
            self.proved = True
        return ids

    def learn(self, new: list[bytes]) -> None:
        """Ids of many words. A run of Latin letters, or of marks after one, is one unit of the
        tokenizer, which its last id tells by a word end: such parts are encoded in one call,
        lower-cased as the tokenizer does first. Any other word is encoded by itself."""
        if len(self.parts) > 2 * CACHE_WORDS:
            self.parts.clear()
        known, parts = self.known, self.parts
        every = b"\n".join(new).decode()  # words hold no line feed
        stems = [s.rstrip(MARKS) for s in every.split("\n")] if new else []
        fit = [s.isalpha() and (s.isascii() or max(s) <= "\xff") for s in stems]
        for w in compress(new, map(not_, fit)):
            known[w] = self._encode(w.decode()).tobytes()
        words, lows = list(compress(new, fit)), [s.lower() for s in compress(stems, fit)]
        # the marks after a stem; its bytes are as many as the word's without them
        tails = [w[len(w.rstrip(MARK_BYTES)) :] for w in words]
        for tail in set(tails):
            if tail not in parts:
                parts[tail] = self._encode(tail.decode()).tobytes() if tail else b""
        names = list({low for low in lows if low not in parts})
        for at in range(0, len(names), 2000):
            some = names[at : at + 2000]
            ids = self._encode_letters(some)
            stops = (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
            if len(stops) == len(some):
                raw = ids.tobytes()
                parts.update(zip(some, [raw[i:j] for i, j in zip([0, *stops], stops, strict=False)], strict=True))
            else:
                for x in some:
                    parts[x] = self._encode(x).tobytes()
        known.update(zip(words, [parts[low] + parts[tail] for low, tail in zip(lows, tails, strict=True)], strict=True))

    def ids(self, texts: list[bytes]) -> list[bytes]:
        split = [t.split() for t in texts]
        words = set().union(*split)
        if len(self.known) > CACHE_WORDS:
            self.known, self.older = {}, self.known
        known, older = self.known, self.older
        known.update((w, older[w]) for w in words if w in older and w not in known)
        self.learn([w for w in words if w not in known])
        return [b"".join(map(known.__getitem__, words)) for words in split]


_ENCODERS: dict[str, WordEncoder] = {}


def encoder_of(tokenizer: str) -> WordEncoder:
    """The worker's encoder, which keeps its words from task to task."""
    if tokenizer not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[tokenizer] = WordEncoder(tokenizer)
    return _ENCODERS[tokenizer]


def pieces(docs: DataFrame, tokenizer: str, window: int = WINDOW, key: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """key, start, length, ids_crc32, doc_tokens (and ids) of each piece of every document."""
    small_batches(docs.sparkSession)
    end = np.array([END_ID], dtype="<u4").tobytes()
    fields = [("_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64())] + [("ids", pa.binary())] * with_ids
    schema = pa.schema(fields)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(tokenizer)
        for batch in batches:
            data, bounds = text_buffers(batch.column(1))
            raw, ids = data.tobytes(), batch.column(0).to_pylist()
            at = 0
            while at < len(ids):
                to = max(at + 1, int(np.searchsorted(bounds, bounds[at] + (1 << 20), side="right")) - 1)
                out: list[tuple] = []
                for i, got in zip(range(at, to), encoder.ids([raw[bounds[i] : bounds[i + 1]] for i in range(at, to)]), strict=True):
                    got += end
                    n = len(got) // 4
                    for s in range(0, n, window):
                        part = got[4 * s : 4 * (s + window)]
                        out.append((ids[i], s, len(part) // 4, zlib.crc32(part), n) + (part,) * with_ids)
                cols = list(zip(*out, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)
                at = to

    spark_schema = "_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * with_ids
    got = docs.select(F.col(key).cast("long").alias("_id"), F.col(text).alias("text")).mapInArrow(tidied(cut), spark_schema)
    return got.withColumnRenamed("_id", key)


def pack(parts: DataFrame, window: int = WINDOW, key: str = "doc_id") -> DataFrame:
    """Adds sequence_id and offset to pieces (of at most ``window`` ids each)."""
    total = parts.agg(F.sum("length")).first()[0] or 0
    groups = max(1, total // (window * GROUP_WINDOWS))
    salted = parts.withColumn("_group", F.pmod(F.xxhash64(key, "start"), F.lit(groups)).cast("long"))

    def place(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", key, "start", "ids_crc32"], ascending=[False, True, True, True], kind="stable")
        w, o = best_fit(pdf["length"].to_numpy(), window)
        return pdf.assign(sequence_id=pdf["_group"].to_numpy() * (1 << 32) + w, offset=o)

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in salted.schema)
    return salted.groupBy("_group").applyInPandas(place, f"{fields}, sequence_id long, offset long").drop("_group")


def pack_documents(docs: DataFrame, tokenizer: str, window: int = WINDOW, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Every document's pieces with their places."""
    return pack(stage(pieces(docs, tokenizer, window, key, text), "pack-pieces"), window, key)


def write_sequences(docs: DataFrame, path: str, tokenizer: str, window: int = WINDOW, key: str = "doc_id", text: str = "text") -> None:
    """Write packed sequences: sequence_id, ids (array of int, unpadded), spans."""
    placed = pack(stage(pieces(docs, tokenizer, window, key, text, with_ids=True), "pack-ids"), window, key)
    blob = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("offset", "ids"))), lambda x: F.hex(x["ids"])), "")
    spans = F.array_sort(F.collect_list(F.struct("offset", "length", key, "start")))
    placed.groupBy("sequence_id").agg(F.unhex(blob).alias("ids_le32"), spans.alias("spans")).write.parquet(path)
