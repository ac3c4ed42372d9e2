"""Exact n-gram Jaccard join through parity sketches.

A document's set is its distinct word n-grams. Every n-gram flips one bit of a sketch, so the
Hamming distance of two sketches is at most the symmetric difference of the sets, and sets of
Jaccard similarity t or more differ in at most (1 - t) / (1 + t) of their sizes' sum.

Sizes fall into bands that grow by half. For each band the sketch is cut into more parts than
sets that may link in that band can differ in, so by the pigeonhole principle linked sets agree
in whole parts. A document publishes its non-empty parts in its own band and in lower bands that
hold sizes of at least t times its own; equal parts meet in a bucket. If a document has so many
empty parts that agreement in a non-empty one isn't certain, it publishes the empty ones too.

A document has ``spare`` published parts at least in common with any document it links with.
So it leaves its spare - 1 fullest buckets: of the parts that two linked documents share, the
one with the smallest bucket is among those that both keep. A document that publishes empty parts
counts on them, but a partner that publishes none may share fewer; what they share is filled, so
the first leaves empty parts only. Any other document with fewer shared
parts than ``spare`` links with nothing. Documents with the same set are one member, named by the
least identifier, and only it publishes, so exact copies never fill a bucket. The buckets that are left are matched in two passes, so that a group of copies
doesn't become all its pairs:
1. every member with the bucket's least one; links found merge into components;
2. members of different components that still share a bucket.
Candidates pass the sketches' Hamming distance, then the exact intersection of the sets. No link
between components is lost, whatever the sizes.

Cases: A-Z are lower-cased; with fewer words than n the whole sequence is the one n-gram; a text
without words, or null, has the empty set and links with nothing; an identifier names one
document (rows that repeat it share a component); an empty table gives an empty result; other
columns are ignored. N-grams are hashes of 64 bits; sets are held equal by 128 bits and their size.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import near_semi, small_batches, stage, tidied
from .components import components
from .wordkernel import gram_hashes, mix64, signed, word_chunks

NGRAM = 5
PERCENT = 80
SKETCH_WORDS = 16
SPARE = 0.2
_U = np.uint64
#: Bit of a key of an empty part, above the bands.
EMPTY = _U(128)


def band_edges(top: int = 1 << 40) -> np.ndarray:
    """Least sizes of the bands: each half as large again as the one before."""
    edges = [1]
    while edges[-1] <= top:
        edges.append(max(edges[-1] + 1, edges[-1] * 3 // 2))
    return np.array(edges, dtype=np.int64)


EDGES = band_edges()


def most_different(band: int, percent: int = PERCENT) -> int:
    """What two linked sets, the smaller of them in the band, can differ in at most: by
    100 i >= percent (a + b - i), d = a + b - 2 i is at most (100 - percent)(a + b) / (100 + percent),
    and the larger has 100 / percent of the smaller's size at most."""
    small = int(EDGES[band + 1] - 1)
    large = small * 100 // percent
    return (100 - percent) * (small + large) // (100 + percent)


def parts_of(band: int, percent: int = PERCENT) -> int:
    d = most_different(band, percent)
    return d + max(1, int(np.ceil(SPARE * d)))


def shingle_sets(column: pa.Array, n: int = NGRAM) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, bounds, hashes): sorted distinct n-gram hashes of each document."""
    for a, b, w in word_chunks(column, lower=True):
        count = np.diff(w.first)
        grams, inside = gram_hashes(w.hashes, n), w.inside(n)
        doc = np.repeat(np.arange(b - a), count)
        short = np.flatnonzero((count > 0) & (count < n))
        extra = np.array([gram_hashes(w.hashes[w.first[d] : w.first[d + 1]], int(count[d]))[0] ^ _U(count[d]) for d in short], dtype=np.uint64)
        h = np.concatenate([grams[inside], extra])
        o = np.concatenate([doc[inside], short])
        order = np.lexsort((h, o))
        h, o = h[order], o[order]
        new = np.ones(len(h), dtype=bool)
        new[1:] = (h[1:] != h[:-1]) | (o[1:] != o[:-1])
        h, o = h[new], o[new]
        yield a, b, np.searchsorted(o, np.arange(b - a + 1)), h


def publish(bounds: np.ndarray, h: np.ndarray, percent: int = PERCENT, keys: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document, key) of each published part, and (document, band, spare) of each publication:
    of ``spare`` published parts at least one agrees with any linked document's. A key's low
    byte is its band, plus EMPTY if the part is empty; spare is negative where empty parts are
    published, as then only these may be left."""
    size = np.diff(bounds)
    own = np.searchsorted(EDGES, size, side="right") - 1
    docs, bands = [], []
    for band in np.unique(own[size > 0]):
        for lower in range(int(band), -1, -1):
            top = int(EDGES[lower + 1] - 1)
            mine = np.flatnonzero((own == band) & (size > 0) & (top * 100 >= percent * size))
            if not len(mine):
                break
            docs.append(mine)
            bands.append(np.full(len(mine), lower))
    if not docs:
        z = np.zeros(0, dtype=np.int64)
        return z, z.astype(np.uint64), z, z, z
    doc, band = np.concatenate(docs), np.concatenate(bands)
    parts = np.array([parts_of(int(x), percent) for x in range(int(band.max()) + 1)])[band]
    differ = np.array([most_different(int(x), percent) for x in range(int(band.max()) + 1)])[band]
    base = np.cumsum(parts) - parts
    count = size[doc]
    token = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(bounds[:-1][doc], count)
    value = h[token]
    slot = ((value >> _U(20)) % np.repeat(parts, count).astype(np.uint64)).astype(np.int64) + np.repeat(base, count)
    filled = np.bincount(slot, minlength=parts.sum()) > 0
    empty = parts - np.add.reduceat(filled.astype(np.int64), base)
    sure = parts - differ - empty >= 1
    spare = np.where(sure, parts - differ - empty, differ - parts)
    if not keys:
        return doc, np.zeros(0, dtype=np.uint64), doc, band, spare
    word = np.zeros(len(filled), dtype=np.uint64)
    np.bitwise_xor.at(word, slot, mix64(value))  # the flipped bits of a part, as a fingerprint
    shown = filled | np.repeat(~sure, parts)
    where = np.flatnonzero(shown)
    which = np.repeat(np.arange(len(doc)), parts)[where]
    part = (where - base[which]).astype(np.uint64)
    key = mix64(word[where] + mix64(part * _U(0x9E3779B97F4A7C15) + band[which].astype(np.uint64) + _U(1)))
    key = (key & ~_U(255)) | band[which].astype(np.uint64) | np.where(filled[where], _U(0), EMPTY)
    return doc[which], key, doc, band, spare


def sketch(bounds: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Parity sketches of SKETCH_WORDS x 64 bits."""
    size = np.diff(bounds)
    bit = (h >> _U(7)) % _U(SKETCH_WORDS * 64)
    at = np.repeat(np.arange(len(size)), size) * SKETCH_WORDS + (bit >> _U(6)).astype(np.int64)
    out = np.zeros(len(size) * SKETCH_WORDS, dtype=np.uint64)
    np.bitwise_xor.at(out, at, _U(1) << (bit & _U(63)))
    return out


def set_hashes(bounds: np.ndarray, h: np.ndarray, seed: int = 0x51ED27) -> np.ndarray:
    """A hash of each whole set."""
    total = np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum(mix64(h + _U(seed)))])
    return mix64(total[bounds[1:]] - total[bounds[:-1]] + np.diff(bounds).astype(np.uint64))


def _lists(values: np.ndarray, sizes: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(values))


def _mapper(n: int, percent: int, kind: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            for a, b, bounds, h in shingle_sets(batch.column(1), n):
                mine, size = ids[a:b], np.diff(bounds)
                if kind == "sizes":
                    _, _, d, band, spare = publish(bounds, h, percent, keys=False)
                    order = np.argsort(d, kind="stable")
                    per = np.bincount(d, minlength=b - a)
                    cols = [mine, size, _lists(signed(sketch(bounds, h)), np.full(b - a, SKETCH_WORDS)), _lists(band[order], per), _lists(spare[order], per), signed(set_hashes(bounds, h)), signed(set_hashes(bounds, h, 0x2C9277B5))]
                    names = ["id", "n", "sketch", "bands", "spares", "same", "same2"]
                elif kind == "keys":
                    d, key, *_ = publish(bounds, h, percent)
                    cols, names = [signed(key), mine[d]], ["key", "id"]
                else:
                    cols, names = [mine, _lists(signed(h), size)], ["id", "set"]
                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c) for c in cols], names=names)

    return tidied(run)


_SCHEMA = {"sizes": "id long, n long, sketch array<long>, bands array<long>, spares array<long>, same long, same2 long", "keys": "key long, id long", "sets": "id long, set array<long>"}


class ParityJoin:
    """The join over (id, text) rows; ``sizes`` has every document."""

    def __init__(self, docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = NGRAM, percent: int = PERCENT):
        small_batches(docs.sparkSession)
        self.docs = docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text"))
        self.named = self.docs.where(F.col("id").isNotNull())
        self.n, self.percent = n, percent
        self.sizes = stage(self._map(self.named, "sizes"), "sizes")
        heads = self.sizes.where("n > 0").groupBy("n", "same", "same2").agg(F.min("id").alias("head"), F.count(F.lit(1)).alias("copies"))
        # sets that occur once need no entry: their documents are their own heads
        self.copies = stage(self.sizes.join(heads.where("copies > 1"), ["n", "same", "same2"]).select("id", "head"), "copies")

    def _map(self, rows: DataFrame, kind: str) -> DataFrame:
        return rows.mapInArrow(_mapper(self.n, self.percent, kind), _SCHEMA[kind])

    def buckets(self) -> DataFrame:
        """(key, id) of the buckets that decide: of a document's in a band, those no fuller than
        its ``spare``-th fullest."""
        by = Window.partitionBy("key")
        spent = self.copies.where("id > head").select("id").distinct()
        # texts that share no cell with a copy aren't moved
        first = near_semi(self.named, spent, "id", anti=True).unionByName(near_semi(self.named, spent, "id").join(spent, "id", "left_anti"))
        keys = self._map(first, "keys")
        full = keys.select("key", "id", F.min("id").over(by).alias("least"), F.max("id").over(by).alias("most"), F.count(F.lit(1)).over(by).alias("n"))
        filled = F.col("key").bitwiseAND(F.lit(int(EMPTY))) == 0
        met = full.where("least < most").select("key", "id", "n", F.col("key").bitwiseAND(F.lit(255 - int(EMPTY))).alias("band"))
        heads = self.sizes.join(spent, "id", "left_anti")
        spare = heads.select("id", F.explode(F.arrays_zip("bands", "spares")).alias("z")).select("id", F.col("z.bands").alias("band"), F.col("z.spares").alias("spare"))
        place = Window.partitionBy("id", "band").orderBy(F.desc("n"))
        ranked = met.withColumn("place", F.rank().over(place)).withColumn("all", F.count(F.lit(1)).over(Window.partitionBy("id", "band")))
        # rank r: r - 1 buckets are fuller; no fuller than the spare-th means that its group of
        # equals reaches place ``spare``
        equals = F.count(F.lit(1)).over(Window.partitionBy("id", "band", "n"))
        kept = ranked.withColumn("equals", equals).join(spare, ["id", "band"]).where((F.col("spare") < 0) & filled | (F.col("place") + F.col("equals") - 1 >= F.abs("spare"))).select("key", "id")
        return stage(kept.distinct(), "buckets")

    def verify(self, pairs: DataFrame) -> DataFrame:
        """The pairs (a, b) that link: sizes, then Hamming distance, then sets."""
        side = lambda c: self.sizes.select(F.col("id").alias(c), F.col("n").alias(f"n_{c}"), F.col("sketch").alias(f"s_{c}"))
        both = F.col("n_a") + F.col("n_b")
        p = F.lit(self.percent)
        close = pairs.join(side("a"), "a").join(side("b"), "b").where(F.least("n_a", "n_b") * 100 >= p * F.greatest("n_a", "n_b"))
        apart = F.aggregate(F.zip_with("s_a", "s_b", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)
        close = stage(close.where(apart * (p + 100) <= (F.lit(100) - p) * both).select("a", "b", "n_a", "n_b").distinct(), "close")
        ids = close.select(F.col("a").alias("id")).unionByName(close.select(F.col("b").alias("id"))).distinct()
        wanted = near_semi(self.named, ids, "id").join(ids, "id", "left_semi")
        sets = stage(self._map(wanted, "sets"), "sets")
        met = close.join(sets.select(F.col("id").alias("a"), F.col("set").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("set").alias("y")), "b")
        common = F.size(F.array_intersect("x", "y"))
        return met.select("a", "b", common.alias("common"), both.alias("both")).where(F.col("common") * 100 >= p * (F.col("both") - F.col("common"))).select("a", "b")

    def links(self) -> DataFrame:
        """Verified links whose components are the join's."""
        buckets = self.buckets()
        least = buckets.groupBy("key").agg(F.min("id").alias("a"))
        star = buckets.join(least, "key").where("id > a").select("a", F.col("id").alias("b")).distinct()
        first = stage(self.verify(star), "links")
        group = stage(components(first).select("id", "component"), "groups")
        labelled = stage(buckets.join(group, "id", "left").select("key", "id", F.coalesce("component", "id").alias("component")), "labelled")
        mixed = labelled.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("key")
        half = SKETCH_WORDS // 2
        # folding a sketch on itself keeps it a parity sketch; as plain columns it is compared in the join
        folded = self.sizes.select("id", "n", *[F.col("sketch")[i].bitwiseXOR(F.col("sketch")[i + half]).alias(f"f{i}") for i in range(half)])
        rows = stage(labelled.join(mixed, "key", "left_semi").join(folded, "id"), "meeting")
        x, y = rows.alias("x"), rows.alias("y")
        apart = sum((F.bit_count(F.col(f"x.f{i}").bitwiseXOR(F.col(f"y.f{i}"))) for i in range(half)), F.lit(0))
        p = F.lit(self.percent)
        near = (F.least("x.n", "y.n") * 100 >= p * F.greatest("x.n", "y.n")) & (apart * (p + 100) <= (F.lit(100) - p) * (F.col("x.n") + F.col("y.n")))
        meet = x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.component") < F.col("y.component")) & near)
        rest = meet.select(F.least("x.id", "y.id").alias("a"), F.greatest("x.id", "y.id").alias("b")).distinct()
        return first.unionByName(stage(self.verify(rest), "links"))

    def groups(self) -> DataFrame:
        """id, n_shingles, component_id of every row."""
        joined = components(self.links())
        headed = self.sizes.select("id", "n").join(self.copies.distinct(), "id", "left").select("id", "n", F.coalesce("head", "id").alias("head"))
        member = headed.join(joined.withColumnRenamed("id", "head"), "head", "left").select("id", "n", F.coalesce("component", "head").alias("component"))
        nameless = self._map(self.docs.where(F.col("id").isNull()).select(F.lit(0).cast("long").alias("id"), "text"), "sizes")
        nameless = nameless.select(F.lit(None).cast("long").alias("id"), "n", F.lit(None).cast("long").alias("component"))
        return member.unionByName(nameless).select("id", F.col("n").alias("n_shingles"), F.col("component").alias("component_id"))


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = NGRAM, percent: int = PERCENT) -> DataFrame:
    """key, n_shingles, component_id of every row."""
    return ParityJoin(docs, key, text, n, percent).groups().withColumnRenamed("id", key)
