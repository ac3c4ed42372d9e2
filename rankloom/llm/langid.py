"""Language identification by a byte convolutional network, trained in numpy.

Bytes are embedded; filters of several widths slide over fixed-length windows; each filter
keeps its maximum over the window, and a softmax layer reads the maxima. A text's prediction is
the mean of its windows' softmax outputs, weighted by their bytes; windows overlap by the
widest filter less one, so that no byte sequence is lost between two of them.

Training takes a bounded sample of labelled rows: about ``docs_per_label`` documents of each label
(a documented parameter), chosen by a hash of the identifier, ``windows_per_doc`` windows
of each, spread over the whole text. Every window of every text is classified.

Cases: a null text, or one without a letter, is ``und`` with score 0; without any labelled row
every text is ``und``; very long texts are read window by window; ties go to the label that
sorts first; repeated rows are predicted each; an empty table gives an empty result. Neither
the identifier nor any other column is an input of a prediction; columns may have any names, and
carried ones that are called as the two results call for other ``names`` of these.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from .common import quoted, small_batches, tidied
from .wordkernel import LOWER, text_buffers

WINDOW = 256
WIDTHS = (2, 3, 4)
FILTERS = 16
EMBED = 8
UNKNOWN = "und"
#: Windows that are classified at once.
BATCH = 256
_LETTER = re.compile(r"[^\W\d_]")


@dataclass
class ByteNet:
    labels: list[str]
    embed: np.ndarray  # 256 x EMBED
    filters: list[np.ndarray]  # width x EMBED x FILTERS each
    bias: np.ndarray  # all filters
    out: np.ndarray  # all filters x labels
    out_bias: np.ndarray

    def tables(self) -> list[list[np.ndarray]]:
        """A filter's response is a sum of one term a byte; terms of two adjacent bytes are
        added beforehand, so a window's responses are a few row look-ups."""
        got = []
        for w in self.filters:
            single = [(self.embed @ w[j]).astype(np.float32) for j in range(len(w))]
            pairs = [(single[j][:, None, :] + single[j + 1][None, :, :]).reshape(65536, -1) for j in range(0, len(w) - 1, 2)]
            got.append(pairs + ([single[-1]] if len(w) % 2 else []))
        return got


def windows(data: np.ndarray, bounds: np.ndarray, step: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes padded with 0, document of each window, bytes in it) of adjacent documents."""
    lens = np.diff(bounds)
    counts = np.maximum(1, -(-np.maximum(lens - (WINDOW - step), 0) // step))
    owner = np.repeat(np.arange(len(lens)), counts)
    nth = np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts)
    start = bounds[:-1][owner] + nth * step
    size = np.minimum(WINDOW, bounds[1:][owner] - start)
    padded = np.concatenate([data, np.zeros(WINDOW, dtype=np.uint8)])
    got = padded[start[:, None] + np.arange(WINDOW)[None, :]]
    got[np.arange(WINDOW)[None, :] >= size[:, None]] = 0
    return got, owner, size


def _softmax(z: np.ndarray) -> np.ndarray:
    z = np.exp(z - z.max(axis=1, keepdims=True))
    return z / z.sum(axis=1, keepdims=True)


def pooled(tables: list[list[np.ndarray]], x: np.ndarray) -> np.ndarray:
    """Maxima of all filters over each window (before bias)."""
    pair = x[:, :-1].astype(np.int32) * 256 + x[:, 1:]
    out = []
    for width, parts in zip(WIDTHS, tables, strict=True):
        n = x.shape[1] - width + 1
        total = None
        for j, table in enumerate(parts):
            at = (pair if len(table) == 65536 else x)[:, 2 * j : 2 * j + n]
            rows = table.take(at, axis=0)
            total = rows if total is None else np.add(total, rows, out=total)
        out.append(total.max(axis=1))
    return np.concatenate(out, axis=1)


def train(x: np.ndarray, y: np.ndarray, labels: list[str], epochs: int = 12, batch: int = 64, rate: float = 0.01, seed: int = 3) -> ByteNet:
    """Adam on cross-entropy; gradients pass through each filter's maximal position."""
    rng = np.random.default_rng(seed)
    n_out = len(WIDTHS) * FILTERS
    p = {"embed": rng.normal(0, 0.5, (256, EMBED)), "bias": np.zeros(n_out), "out": rng.normal(0, 0.2, (n_out, len(labels))), "out_bias": np.zeros(len(labels))}
    p |= {f"w{k}": rng.normal(0, (k * EMBED) ** -0.5, (k, EMBED, FILTERS)) for k in WIDTHS}
    m, v, t = {k: np.zeros_like(a) for k, a in p.items()}, {k: np.zeros_like(a) for k, a in p.items()}, 0
    for _ in range(epochs):
        order = rng.permutation(len(x))
        for at in range(0, len(x), batch):
            rows = order[at : at + batch]
            xb, yb, n = x[rows], y[rows], len(rows)
            e = p["embed"][xb]
            best, where = [], []
            for k in WIDTHS:
                length = WINDOW - k + 1
                z = sum(e[:, j : j + length] @ p[f"w{k}"][j] for j in range(k))
                where.append(z.argmax(axis=1))
                best.append(z.max(axis=1))
            pre = np.concatenate(best, axis=1) + p["bias"]
            act = np.maximum(pre, 0)
            prob = _softmax(act @ p["out"] + p["out_bias"])
            prob[np.arange(n), yb] -= 1
            prob /= n
            g = {"out": act.T @ prob, "out_bias": prob.sum(0), "embed": np.zeros_like(p["embed"])}
            back = (prob @ p["out"].T) * (pre > 0)
            g["bias"] = back.sum(0)
            for i, k in enumerate(WIDTHS):
                b = back[:, i * FILTERS : (i + 1) * FILTERS]
                g[f"w{k}"] = np.zeros_like(p[f"w{k}"])
                for j in range(k):
                    seen = np.take_along_axis(xb, where[i] + j, axis=1)
                    g[f"w{k}"][j] = np.einsum("nf,nfe->ef", b, p["embed"][seen])
                    np.add.at(g["embed"], seen.ravel(), (b[:, :, None] * p[f"w{k}"][j].T[None]).reshape(-1, EMBED))
            t += 1
            for k, a in g.items():
                m[k] = 0.9 * m[k] + 0.1 * a
                v[k] = 0.999 * v[k] + 0.001 * a * a
                p[k] -= rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    return ByteNet(labels, p["embed"], [p[f"w{k}"] for k in WIDTHS], p["bias"].astype(np.float32), p["out"].astype(np.float32), p["out_bias"].astype(np.float32))


def held_out(key: str = "doc_id", folds: int = 5) -> Column:
    return F.pmod(F.crc32(F.coalesce(F.col(key).cast("string"), F.lit(""))), F.lit(folds)) == 0


def fit(docs: DataFrame, key: str = "doc_id", text: str = "text", label: str = "lang", folds: int = 5, docs_per_label: int = 400, windows_per_doc: int = 4) -> ByteNet | None:
    """Train on the rows outside the held-out fold; None if none has a label and a letter."""
    known = docs.where(~held_out(key, folds) & F.col(label).isNotNull()).select(F.col(key).alias("_id"), F.col(text).alias("_text"), F.col(label).alias("_label"))
    counts = {r["_label"]: r["count"] for r in known.groupBy("_label").count().collect()}
    if not counts:
        return None
    share = F.element_at(F.create_map(*[x for k, n in counts.items() for x in (F.lit(k), F.lit(docs_per_label / n))]), F.col("_label"))
    drawn = F.pmod(F.xxhash64(F.lit(23), "_id"), F.lit(1 << 30)) < share * (1 << 30)
    size = F.char_length("_text")
    start = lambda i: (size * i / windows_per_doc).cast("int") + 1
    pieces = F.array(*[F.substring(F.col("_text"), start(i), F.lit(WINDOW)) for i in range(windows_per_doc)])
    sample = known.where(drawn & F.col("_text").isNotNull()).select("_label", pieces.alias("p")).toPandas().sort_values("_label", kind="stable")
    labels = sorted(counts)
    x, y = [], []
    for lab, ps in sorted(((a, tuple(b)) for a, b in zip(sample["_label"], sample["p"], strict=True))):
        for s in dict.fromkeys(ps):
            if _LETTER.search(s):
                raw = LOWER[np.frombuffer(s.encode()[:WINDOW], dtype=np.uint8)]
                x.append(np.pad(raw, (0, WINDOW - len(raw))))
                y.append(labels.index(lab))
    return train(np.array(x), np.array(y), labels) if x else None


def predict(docs: DataFrame, net: ByteNet | None, key: str = "doc_id", text: str = "text", carry: tuple[str, ...] = (), names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """key, lang_pred, score (called ``names``; and ``carry`` columns unchanged) of every row."""
    spark = docs.sparkSession
    small_batches(spark)
    kept = [key, *[c for c in carry if c != key]]
    # plain names while Python has the columns, as theirs may need quoting
    base = docs.select(*[F.col(quoted(c)).alias(f"c{i}") for i, c in enumerate(kept)], F.col(text).alias("body"))
    plain = base.columns[:-1]
    shared = spark.sparkContext.broadcast(net)  # a fixed number of weights

    def classify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        tables = model.tables() if model else []
        step = WINDOW - max(WIDTHS) + 1
        for batch in batches:
            column = batch.column(len(kept))
            n = len(column)
            pred, score = [UNKNOWN] * n, np.zeros(n)
            ok = np.array([s is not None and _LETTER.search(s) is not None for s in column.to_pylist()], dtype=bool) & bool(model)
            data, bounds = text_buffers(column)
            a = 0
            while model and a < n:
                b = max(a + 1, int(np.searchsorted(bounds, bounds[a] + (1 << 17), side="right")) - 1)
                x, owner, size = windows(LOWER[data[bounds[a] : bounds[b]]], bounds[a : b + 1] - bounds[a], step)
                total, weight = np.zeros((b - a, len(model.labels))), np.zeros(b - a)
                for s in range(0, len(x), BATCH):
                    act = np.maximum(pooled(tables, x[s : s + BATCH]) + model.bias, 0)
                    prob = _softmax(act @ model.out + model.out_bias) * size[s : s + BATCH, None]
                    np.add.at(total, owner[s : s + BATCH], prob)
                np.add.at(weight, owner, size)
                best = total.argmax(axis=1)
                for i in np.flatnonzero(ok[a:b]):
                    pred[a + i] = model.labels[best[i]]
                    score[a + i] = min(1.0, total[i, best[i]] / max(weight[i], 1))
                a = b
            cols = [batch.column(i) for i in range(len(kept))]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(pred, pa.string()), pa.array(score)], names=[*plain, "pred", "score"])

    schema = StructType([*base.schema.fields[:-1], StructField("pred", StringType()), StructField("score", DoubleType())])
    return base.mapInArrow(tidied(classify), schema).toDF(*kept, *names)
