"""Whole Arrow batches of sequences as flat arrays of letters, for queries over every position.

A batch's letters lie one after another, two pads on each side of a sequence; labels, previous
labels and template keys are array arithmetic on their codes. Letters are those of text.LETTERS and
the pads, a code each below CODES. The keys of a position are numbered template by template: the
letters at -2..2, then the four adjacent pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import text as T

ALPHABET = "".join(T.PADS) + "abcdefghijklmnopqrstuvwxyzäöüßçéèêíñó"
CODES = len(ALPHABET)
_CODE = np.zeros(256, dtype=np.uint8)
_CODE[[ord(x) for x in ALPHABET]] = np.arange(CODES)
_POINT = np.array([ord(x) for x in ALPHABET], dtype=np.uint32)
#: Template keys by number, and the label pairs of a key: cur * 5 + prev.
KEYS, PAIRS = 5 * CODES + 4 * CODES * CODES, 20
#: Sequences whose cells are sorted at once: their number and a cell's fit into 32 bits with a sign.
SORTED = 1 << 12
#: Windows that a task gathers before it adds them up and hands them on.
TALLY_ROWS = 2_000_000
#: Letters of a sequence batch that are decoded side by side.
WIDTH = 2_048


class Flat:
    """codes (with pads), at (places of the letters), seq (their sequence), first (bounds of the
    sequences among the letters), cur, prev."""

    def __init__(self, words: pa.ListArray):
        inner = words.flatten()
        ends = np.cumsum(pc.utf8_length(inner).to_numpy(zero_copy_only=False).astype(np.int64))
        lists = np.append(0, np.cumsum(pc.list_value_length(words).to_numpy(zero_copy_only=False).astype(np.int64)))
        self.first = np.append(0, ends)[lists]
        text = "".join(inner.to_pylist())
        n, m = len(text), len(words)
        self.seq = np.repeat(np.arange(m), np.diff(self.first))
        self.at = np.arange(n) + 4 * self.seq + 2
        self.codes = np.zeros(n + 4 * m, dtype=np.uint8)
        self.codes[self.at] = _CODE[np.frombuffer(text.encode("latin-1"), dtype=np.uint8)]
        after = self.first[1:] + 4 * np.arange(m) + 2
        self.codes[after] = self.codes[after + 1] = 1
        starts = np.append(0, ends[:-1])[: len(ends)]
        self.cur = np.full(n, T.I, dtype=np.uint8)
        self.cur[ends - 1] = T.E
        self.cur[starts] = np.where(ends - starts == 1, T.S, T.B)
        self.prev = before(self.cur, self.first)

    def letter(self, offset: int) -> np.ndarray:
        return self.codes[self.at + offset]

    def keys(self, on: np.ndarray) -> Iterator[np.ndarray]:
        """Numbers of the nine keys of some positions, template by template."""
        near = [self.codes[self.at[on] + o].astype(np.uint32) for o in range(-2, 3)]
        for k in range(5):
            yield near[k] + np.uint32(k * CODES)
        for k in range(4):
            yield near[k] * np.uint32(CODES) + near[k + 1] + np.uint32(5 * CODES + k * CODES * CODES)


def before(labels: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The label before each position; START at a sequence's first."""
    out = np.empty_like(labels)
    out[1:] = labels[:-1]
    out[first[:-1]] = T.START
    return out


def _numbers() -> np.ndarray:
    """toy_number of every key."""
    letter = _POINT.astype(np.int64) % 17
    singles = [letter + len(f"{o}:") + 1 for o in range(-2, 3)]
    pairs = [np.tile(letter + len(f"{o}b:") + 2, CODES) for o in range(-2, 2)]
    return np.concatenate(singles + pairs)


NUMBERS = _numbers()


def cell_table(cell) -> np.ndarray:
    """``cell(number, cur, prev)`` of every key and label pair."""
    table = np.array([[cell(n, c, p) for c in range(4) for p in range(5)] for n in range(T.MAX_NUMBER + 1)])
    return table[NUMBERS]


def position_cells(flat: Flat, table: np.ndarray) -> np.ndarray:
    """Sums of a position's nine rows of the table, for each label pair. A key's number depends on its last
    letter alone, so each letter around the position adds one row."""
    out = np.zeros((len(flat.at), PAIRS), dtype=np.int16)
    for k in range(5):
        rows = table[k * CODES : (k + 1) * CODES].astype(np.int16)
        if k:  # the pair that ends in this letter, whatever its first one
            rows = rows + table[5 * CODES + (k - 1) * CODES * CODES :][:CODES].astype(np.int16)
        out += rows[flat.letter(k - 2)]
    return out


def best_paths(flat: Flat, cells: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best labels of all positions and each sequence's score. Ties go to the smallest previous
    label, then label. Sequences are taken WIDTH at a time in order of length."""
    path, score = np.empty(len(flat.at), dtype=np.uint8), np.empty(len(flat.first) - 1, dtype=np.int64)
    length = np.diff(flat.first)
    order = np.argsort(-length, kind="stable")
    for a in range(0, len(order), WIDTH):
        mine = order[a : a + WIDTH]
        first, size = flat.first[mine], length[mine]
        n, longest = len(mine), int(size[0])
        s = cells[first].reshape(n, 4, 5)[:, :, T.START].astype(np.int64)
        back = np.zeros((longest, n, 4), dtype=np.uint8)
        alive = np.searchsorted(-size, -np.arange(longest), side="left")  # sequences longer than i
        for i in range(1, longest):
            k = alive[i]
            total = cells[first[:k] + i].reshape(k, 4, 5)[:, :, :4] + s[:k, None, :]
            back[i, :k] = total.argmax(axis=2)
            s[:k] = total.max(axis=2)
        score[mine] = s.max(axis=1)
        end = s.argmax(axis=1).astype(np.uint8)
        label = end.copy()
        for i in range(longest - 1, -1, -1):
            k = alive[i]
            path[first[:k] + i] = label[:k]
            if i:
                label[:k] = back[i, np.arange(k), label[:k]]
    return path, score


# --- cells of each sequence --------------------------------------------------------------------


def sequence_cells(flat: Flat, signed: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(sequence, key, label pair, count) of the distinct cells of the gold pairs, or, signed, of gold minus
    all-0 pairs, sorted by sequence; counts of zero are left out."""
    zero = before(np.zeros_like(flat.cur), flat.first)
    gold = flat.cur.astype(np.uint32) * 5 + flat.prev
    for a in range(0, len(flat.first) - 1, SORTED):
        lo, hi = flat.first[a], flat.first[min(a + SORTED, len(flat.first) - 1)]
        on = np.arange(lo, hi)
        if signed:
            on = on[(flat.cur[on] != 0) | (flat.prev[on] != zero[on])]
        own = (flat.seq[on] - a).astype(np.uint32) * np.uint32(KEYS)
        codes = []
        for key in flat.keys(on):
            base = (own + key) * np.uint32(PAIRS)
            codes.append((base + gold[on]) * np.uint32(2) if signed else base + gold[on])
            if signed:
                codes.append((base + zero[on]) * np.uint32(2) + np.uint32(1))
        code = np.sort(np.concatenate(codes))
        if not len(code):
            continue
        sign = 1 - 2 * (code & 1).astype(np.int64) if signed else np.ones(len(code), dtype=np.int64)
        cell = (code >> 1 if signed else code).astype(np.int64)
        heads = np.flatnonzero(np.append(True, cell[1:] != cell[:-1]))
        count, cell = np.add.reduceat(sign, heads), cell[heads]
        cell, count = cell[count != 0], count[count != 0]
        rest, pair = np.divmod(cell, PAIRS)
        yield (rest // KEYS + a, rest % KEYS, pair, count)


def by_sequence(seqs: DataFrame, figures, schema: str) -> DataFrame:
    """seq_id and what ``figures(flat)`` gives for each sequence, as arrays; it may name the sequences
    that have a row."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                found, columns = figures(Flat(batch.column(1)))
                ids = batch.column(0) if found is None else batch.column(0).take(pa.array(found))
                yield pa.RecordBatch.from_arrays([ids, *[pa.array(c) for c in columns]], names=["seq_id", *names])

    return seqs.select("seq_id", "words").mapInArrow(run, "seq_id string, " + schema)


# --- counts over all sequences ------------------------------------------------------------------

_WINDOW = np.uint64(6)


def window_counts(seqs: DataFrame, *carry: str, predict=None) -> DataFrame:
    """carry, window (the five letters around a position), cur, prev, n: how often they occur. With
    ``predict`` (flat -> labels) n is that of the gold pairs less that of the predicted ones. What
    a key counts follows from its windows, which are far fewer than positions."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds: dict[tuple, int] = {}
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def merged() -> pa.RecordBatch:
            code, n = added(*(np.concatenate(x) for x in zip(*held, strict=True)))
            held.clear()
            pair, rest = (code % np.uint64(32)).astype(np.int64), code >> np.uint64(5)
            letters = np.stack([_POINT[((rest >> (_WINDOW * np.uint64(4 - k))) % np.uint64(64)).astype(np.int64)] for k in range(5)], axis=1)
            window = np.ascontiguousarray(letters).view("<U5").ravel()
            kind = (rest >> np.uint64(30)).astype(np.int64)
            names = list(kinds)
            cols = [pa.array([k[i] for k in names], type=types[i]).take(pa.array(kind)) for i in range(len(carry))]
            return pa.RecordBatch.from_arrays([*cols, pa.array(window.tolist(), pa.string()), pa.array((pair // 5).astype(np.int32)), pa.array((pair % 5).astype(np.int32)), pa.array(n)], names=[*carry, "window", "cur", "prev", "n"])

        for batch in batches:
            if not len(batch):
                continue
            types = [batch.column(i + 1).type for i in range(len(carry))]
            flat = Flat(batch.column(0))
            own = zip(*[batch.column(i + 1).to_pylist() for i in range(len(carry))], strict=True) if carry else [()] * len(batch)
            kind = np.array([kinds.setdefault(k, len(kinds)) for k in own], dtype=np.uint64)[flat.seq]
            code = kind
            for o in range(-2, 3):
                code = (code << _WINDOW) | flat.letter(o).astype(np.uint64)
            code <<= np.uint64(5)
            gold = code + (flat.cur.astype(np.uint64) * np.uint64(5) + flat.prev)
            if predict is None:
                held.append(added(gold, np.ones(len(gold), dtype=np.int64)))
            else:
                path = predict(flat)
                other = code + (path.astype(np.uint64) * np.uint64(5) + before(path, flat.first))
                wrong = gold != other
                k = int(wrong.sum())
                held.append(added(np.concatenate([gold[wrong], other[wrong]]), np.repeat(np.array([1, -1]), k)))
            if sum(len(x[0]) for x in held) > TALLY_ROWS:
                yield merged()
        if held:
            yield merged()

    kept = seqs.select("words", *carry)
    schema = ", ".join(f"{c} {kept.schema[c].dataType.simpleString()}" for c in carry) + ", " * bool(carry) + "window string, cur int, prev int, n long"
    return kept.mapInArrow(run, schema).groupBy(*carry, "window", "cur", "prev").agg(F.sum("n").alias("n")).where("n <> 0")


def added(code: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes in order, and the sums of their n."""
    order = np.argsort(code)
    code = code[order]
    heads = np.flatnonzero(np.append(True, code[1:] != code[:-1])) if len(code) else order
    return code[heads], np.add.reduceat(n[order], heads) if len(code) else n


def window_keys(window: str = "window") -> Column:
    """The nine keys of a window's middle, as text.template_keys."""
    at = lambda i, n=1: F.substring(F.col(window), i + 1, n)
    return F.array(*[F.concat(F.lit(f"{o}:"), at(o + 2)) for o in range(-2, 3)], *[F.concat(F.lit(f"{o}b:"), at(o + 2, 2)) for o in range(-2, 2)])


def feature_counts(seqs: DataFrame, *carry: str) -> DataFrame:
    """carry, key, cur, prev, n: gold counts of the template keys."""
    rows = window_counts(seqs, *carry).select(*carry, F.explode(window_keys()).alias("key"), "cur", "prev", "n")
    return rows.groupBy(*carry, "key", "cur", "prev").agg(F.sum("n").alias("n"))


def mistake_counts(seqs: DataFrame, *carry: str) -> DataFrame:
    """carry, key, c, p, v: gold counts less those of the all-0 paths, where they differ."""
    zero = F.when(F.col("prev") == T.START, T.START).otherwise(0)
    pairs = F.array(F.struct(F.col("cur").alias("c"), F.col("prev").alias("p"), F.col("n").alias("v")), F.struct(F.lit(0).alias("c"), zero.alias("p"), (-F.col("n")).alias("v")))
    wrong = window_counts(seqs, *carry).where((F.col("cur") != 0) | (F.col("prev") != zero))
    rows = wrong.select(*carry, "window", F.explode(pairs).alias("x")).groupBy(*carry, "window", "x.c", "x.p").agg(F.sum("x.v").alias("v")).where("v <> 0")
    return rows.select(*carry, F.explode(window_keys()).alias("key"), "c", "p", "v").groupBy(*carry, "key", "c", "p").agg(F.sum("v").alias("v")).where("v <> 0")
