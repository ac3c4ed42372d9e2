"""Training, scoring and parallel merging on Spark.

Exact mode keeps the online order: one group per (corpus, method, setting) is gathered, sorted
and handed to a sequential kernel, all epochs inside one worker; groups run side by side. Parallel
mode trains a shard in each task, adds the shards' accumulators up (sums of mistake matrices
merge) and takes leading pairs from the sum. Scoring broadcasts a model whose size is checked, or
joins by key beyond that.
"""

from __future__ import annotations

import time
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import PADS
from ..llm.common import new_path
from . import kernel as K
from . import online, spread
from . import packed as P

#: Rows of a model table up to which it is broadcast for scoring.
MODEL_ROWS = 2_000_000
#: Share of its objective by which a CRF's step must still lower it.
CRF_STOP = 1e-4
#: Methods that read all sequences in each step, and their penalties.
CRFS, CRF_L2, CRF_L1 = ("crf_l2", "crf_l1"), 1.0, 0.1
METHODS = ("rank1_dual", "alternating", "perceptron", "crf_l2", "crf_l1")


def keys_of(tokens) -> list[list[str]]:
    """The nine keys at each position, as functions.text.template_keys."""
    t = [PADS[0]] * 2 + list(tokens) + [PADS[1]] * 2
    return [[f"{o}:{t[i + 2 + o]}" for o in range(-2, 3)] + [f"{o}b:{t[i + 2 + o]}{t[i + 3 + o]}" for o in range(-2, 2)] for i in range(len(t) - 4)]


def encode(tokens, golds, vocab: dict[str, int], grow: bool):
    out = []
    for tk, gold in zip(tokens, golds, strict=True):
        rows = [[vocab.setdefault(k, len(vocab)) if grow else vocab.get(k, -1) for k in ks] for ks in keys_of(tk)]
        out.append((np.array(rows, dtype=np.int64), np.array(gold, dtype=np.int64)))
    return out


def word_shape(w: str) -> str:
    kinds = ["d" if ch.isdigit() else "A" if ch.isupper() else "a" if ch.isalpha() else "." for ch in w[:20]]
    return "".join(k for k, before in zip(kinds, ["", *kinds], strict=False) if k != before)


def chunk_keys(tokens) -> list[list[str]]:
    """Words at -2..2, pairs of shapes around the position, the word's first and last three letters."""
    w = [PADS[0]] * 2 + [t.lower() for t in tokens] + [PADS[1]] * 2
    h = [PADS[0]] * 2 + [word_shape(t) for t in tokens] + [PADS[1]] * 2
    return [[f"w{o}:{w[i + o]}" for o in range(-2, 3)] + [f"h-1:{h[i - 1]}|{h[i]}", f"h0:{h[i]}|{h[i + 1]}", f"p:{w[i][:3]}", f"s:{w[i][-3:]}"] for i in range(2, len(w) - 2)]


#: Key numbers of the chunking templates: hashed, so that blocks of 23 labels have a size bound.
CHUNK_BUCKETS = 1 << 13


def encode_chunks(tokens, golds, vocab: dict[str, int], grow: bool):
    """As encode; keys share CHUNK_BUCKETS hashed numbers, alike in every process."""
    if grow:
        vocab.update((str(i), i) for i in range(CHUNK_BUCKETS))
    out = []
    for tk, gold in zip(tokens, golds, strict=True):
        rows = [[zlib.crc32(k.encode()) % CHUNK_BUCKETS for k in ks] for ks in chunk_keys(tk)]
        out.append((np.array(rows, dtype=np.int64), np.array(gold, dtype=np.int64)))
    return out


def chunk_spans(labels: np.ndarray) -> set[tuple[int, int, int]]:
    """(kind, start, end), as functions.chunks.spans."""
    found, kind, start = set(), 0, 0
    for i, label in enumerate([*labels.tolist(), 0]):
        k = (label + 1) // 2
        if kind and (k != kind or label % 2 == 1):
            found.add((kind, start, i))
        if k and (k != kind or label % 2 == 1):
            start = i
        kind = k
    return found


def fit(method: str, data, n_keys: int, s: int, o: K.Settings, l2: float = CRF_L2, l1: float = CRF_L1) -> K.Fit:
    if method == "rank1_dual":
        return K.fit_rank1(data, n_keys, s, o)
    if method == "perceptron":
        return K.fit_perceptron(data, n_keys, s, o)
    if method == "zero_order":
        return K.fit_perceptron(data, n_keys, s, K.Settings(**{**o.__dict__, "first_order": False}))
    if method == "alternating":
        # an outer step reads the data twice: as many passes as the online learners' epochs
        return K.fit_alternating(data, n_keys, s, o, outer=max(1, o.epochs // 2), inner=1)
    if method in ("crf_l2", "crf_l1"):
        return K.fit_crf(data, n_keys, s, l2 if method == "crf_l2" else 0.0, l1 if method == "crf_l1" else 0.0, iterations=max(1, o.epochs), stop=CRF_STOP)
    raise ValueError(f"unknown method {method!r}")


def word_spans(labels: np.ndarray) -> set[tuple[int, int]]:
    opens = np.flatnonzero(np.isin(labels, (0, 3)) | (np.arange(len(labels)) == 0))
    return set(zip(opens.tolist(), np.append(opens[1:], len(labels)).tolist(), strict=True))


#: Labels that open a word, wherever they are.
word_spans.opens = lambda labels: (labels == 0) | (labels == 3)


#: What differs between tasks: encoder, spans, and settings that its runs share.
SEGMENTATION = (encode, word_spans, {})
CHUNKING = (encode_chunks, chunk_spans, {"zero_order": True, "average": True, "average_weight": "gain"})


def tallied(model: K.Fit, data, spans=word_spans) -> tuple[int, int, int, int]:
    """Spans found, gold and predicted spans together, wrong labels, labels."""
    hits = both = wrong = total = 0
    for keys, y in data:
        got = model.decode(keys)
        a, b = spans(y), spans(got)
        hits, both = hits + len(a & b), both + len(a) + len(b)
        wrong, total = wrong + int((got != y).sum()), total + len(y)
    return hits, both, wrong, total


def evaluate(model: K.Fit, data, spans=word_spans) -> dict[str, float]:
    hits, both, wrong, total = tallied(model, data, spans)
    return {"f1": 200.0 * hits / max(both, 1), "label_error": 100.0 * wrong / max(total, 1)}


RUN_SCHEMA = "corpus string, method string, setting string, epoch int, n_train long, n_test long, f1 double, label_error double, seconds double, n_keys long, nnz long, mistakes long, curve array<double>"


#: Copies of the sequences that a call of runs deals out; each trains its share of the grid.
SHARES = 3
#: Tasks among which (corpus, share) groups are dealt.
RUN_TASKS = 96
#: What stands between the tokens of a line; no token holds it.
GAP = " "


def word_gold(words: list[str]) -> list[int]:
    """As functions.text.bies."""
    out: list[int] = []
    for w in words:
        out += [3] if len(w) == 1 else [0, *[1] * (len(w) - 2), 2]
    return out


def lines(seqs: DataFrame, task) -> DataFrame:
    """corpus, doc_id, sent_no, part, split, fold, line, labels: a sequence as two short strings.
    Words carry their letters and labels, so that segmentation needs no labels beside them."""
    spelled = task is SEGMENTATION and "words" in seqs.columns
    line = F.array_join("words" if spelled else "tokens", GAP)
    labels = F.lit(None).cast("string") if spelled else F.array_join(F.transform("gold", lambda g: F.char(g + 97)), "")
    return seqs.select(F.col("lang").alias("corpus"), "doc_id", "sent_no", "part", "split", "fold", line.alias("line"), labels.alias("labels"))


def unpacked(line: str, labels: str | None) -> tuple[list[str], list[int]]:
    if labels is None:
        words = line.split(GAP)
        return list("".join(words)), word_gold(words)
    return line.split(GAP) if labels else [], [ord(c) - 97 for c in labels]


def new_pack(task) -> P.Pack:
    if task[0] is encode_chunks:
        return P.Pack(chunk_keys, lambda k: zlib.crc32(k.encode()) % CHUNK_BUCKETS)
    return P.Pack(keys_of)


def by_group(rows: DataFrame, task, made: Callable[[str | None, int, P.Pack], list[tuple]], schema: str) -> DataFrame:
    """made(corpus, share, sequences in order) of each (corpus, share) of rows as lines gives them, with
    share and mark. A group streams into its packed form: it is nowhere held as rows of Python objects."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        group, pack = None, None

        def done() -> pd.DataFrame:
            pack.done()
            return pd.DataFrame(made(*group, pack), columns=[c.split()[0] for c in schema.split(", ")])

        for pdf in batches:
            for corpus, share, mark, line, gold in zip(*(pdf[c] for c in ("corpus", "share", "mark", "line", "labels")), strict=True):
                if group != (corpus, share):
                    if group is not None:
                        yield done()
                    group, pack = (corpus, share), new_pack(task)
                pack.add(*unpacked(line, gold), mark)
        if group is not None:
            yield done()

    return dealt(rows).mapInPandas(run, schema)


def dealt(rows: DataFrame) -> DataFrame:
    return rows.repartition(RUN_TASKS, "corpus", "share").sortWithinPartitions("corpus", "share", "doc_id", "sent_no", "part")


def runs(seqs: DataFrame, grid: DataFrame, test_split: str = "test", labels: int = 4, task=SEGMENTATION) -> DataFrame:
    """One row per (corpus, grid row): grid has method, fraction (1..10 tenths), epochs and the
    learner's settings as columns. Train folds below the fraction train, ``test_split`` tests;
    ``curve`` has the label error in training after each epoch (or step).

    A corpus is dealt out SHARES times at most, however many rows the grid has, and streams in order
    into a few bytes a position; the task then makes its share of the online learners' runs on that
    one copy. CRFs read all of a corpus in each step, which its blocks' tasks share."""
    cols = grid.columns
    every = [r.asDict() for r in grid.collect()]
    by_blocks = [s for s in every if s["method"] in CRFS and task[0] is encode]
    compiled = [s for s in every if s["method"] not in CRFS and task[0] in (encode, encode_chunks) and online.fits(settings_of(s, task))]
    rest = [s for s in every if s not in by_blocks and s not in compiled]
    parts = []
    if compiled:
        parts.append(compiled_runs(seqs, compiled, cols, test_split, labels, task))
    if rest or not every:
        parts.append(python_runs(seqs, rest, cols, test_split, labels, task))
    if by_blocks:
        parts.append(crf_runs(seqs, by_blocks, cols, test_split, labels, task))
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def settings_of(s: dict, task) -> K.Settings:
    return K.Settings(epochs=int(s.get("epochs", 1)), steps=int(s.get("steps", 4)), gain=str(s.get("gain", "block_max")), gain_floor=float(s.get("gain_floor", K.GAIN_FLOOR)), spectral=str(s.get("spectral", "delta")), log=False, **task[2])


def copies(seqs: DataFrame, settings: list[dict], test_split: str, task) -> tuple[DataFrame, int]:
    """What the settings read, once for each share of them, and the number of shares."""
    shares = max(1, min(SHARES, len(settings)))
    train = F.col("split") == "train"
    most = max((s["fraction"] for s in settings), default=0)
    named = lines(seqs, task).where((train & (F.col("fold") < most)) | (F.col("split") == test_split))
    return named.select("corpus", F.explode(F.array(*[F.lit(i) for i in range(shares)])).alias("share"), "doc_id", "sent_no", "part", F.when(train, F.col("fold")).otherwise(-1).cast("int").alias("mark"), "line", "labels"), shares


def run_row(corpus, setting: dict, cols: list[str], x, hits: int, both: int, wrong: int, total: int) -> tuple:
    """A row of RUN_SCHEMA; curve comes as text."""
    rest = ",".join(f"{c}={setting[c]}" for c in cols if c not in ("method", "epochs"))
    curve = [100.0 * float(e) for e in x["curve"].split(",") if e]
    return corpus, setting["method"], rest, int(setting.get("epochs", 1)), int(x["n_train"]), int(x["n_test"]), 200.0 * hits / max(both, 1), 100.0 * wrong / max(total, 1), float(x["seconds"]), int(x["n_keys"]), int(x["nnz"]), int(x["mistakes"]), curve


def compiled_runs(seqs: DataFrame, settings: list[dict], cols: list[str], test_split: str, labels: int, task) -> DataFrame:
    rows, shares = copies(seqs, settings, test_split, task)
    wanted = [(i, i % shares, s["method"], s["fraction"], settings_of(s, task)) for i, s in enumerate(settings)]

    def row(corpus, i: int, x, *tally: int) -> tuple:
        return run_row(corpus, settings[i], cols, x, *tally)

    return online.runs(dealt(rows), wanted, labels, CHUNK_BUCKETS if task[0] is encode_chunks else 0, task[1], row, RUN_SCHEMA)


def python_runs(seqs: DataFrame, settings: list[dict], cols: list[str], test_split: str, labels: int, task) -> DataFrame:
    """Settings that online.py lacks, by kernel.py."""
    rows, shares = copies(seqs, settings, test_split, task)

    def one(corpus, setting: dict, pack: P.Pack) -> tuple | None:
        data, held, n_keys = pack.split((pack.marks >= 0) & (pack.marks < setting["fraction"]), pack.marks < 0)
        if not len(data) and not len(held):
            return None
        n_keys = CHUNK_BUCKETS if pack.number else n_keys
        began = time.perf_counter()
        model = fit(setting["method"], data, max(1, n_keys), labels, settings_of(setting, task))
        seconds = time.perf_counter() - began
        nnz = int(sum(np.count_nonzero(x) for x in (model.left, model.right, model.weights, model.zero) if x is not None))
        figures = {"n_train": len(data), "n_test": len(held), "seconds": seconds, "n_keys": n_keys, "nnz": nnz, "mistakes": model.mistakes, "curve": ",".join(repr(float(x)) for _, x in model.curve)}
        return run_row(corpus, setting, cols, figures, *tallied(model, held, task[1]))

    def made(corpus, share: int, pack: P.Pack) -> list[tuple]:
        return [x for i, s in enumerate(settings) if i % shares == share and (x := one(corpus, s, pack))]

    return by_group(rows, task, made, RUN_SCHEMA)


def crf_runs(seqs: DataFrame, settings: list[dict], cols: list[str], test_split: str, labels: int, task) -> DataFrame:
    spark = seqs.sparkSession
    train = F.col("split") == "train"
    most = max(s["fraction"] for s in settings)
    rows = lines(seqs, task).where((train & (F.col("fold") < most)) | (F.col("split") == test_split)).withColumn("mark", F.when(train, F.col("fold")).otherwise(-1).cast("int"))
    stored = spread.blocks(rows, new_path(spark, "runs-blocks"))
    return spark.createDataFrame(spread.fit_crfs(stored, settings, cols, labels, task[1], online.tallied, CRF_L2, CRF_L1, CRF_STOP), RUN_SCHEMA)


MODEL_SCHEMA = "corpus string, key string, left array<double>, right array<double>, gain double"


def train_models(seqs: DataFrame, epochs: int = 1) -> DataFrame:
    """Rank-one models by language: one row per key, ready to store and to join."""

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["doc_id", "sent_no", "part"])
        vocab: dict[str, int] = {}
        data = encode(pdf["tokens"], pdf["gold"], vocab, True)
        m = K.fit_rank1(data, len(vocab), 4, K.Settings(epochs=epochs))
        return pd.DataFrame({"corpus": key[0], "key": list(vocab), "left": list(m.left), "right": list(m.right), "gain": m.scale})

    return seqs.where("split = 'train'").select(F.col("lang").alias("corpus"), "doc_id", "sent_no", "part", "tokens", "gold").groupBy("corpus").applyInPandas(run, MODEL_SCHEMA)


def predict(seqs: DataFrame, model: DataFrame) -> DataFrame:
    """seq_id, lang, pred (array): decode with each language's model. Up to MODEL_ROWS rows the
    model goes to every worker; beyond, potentials are added up by a join on the key."""
    if model.limit(MODEL_ROWS + 1).count() > MODEL_ROWS:
        return predict_joined(seqs, model)
    table = model.toPandas()
    packed = {c: (dict(zip(g["key"], range(len(g)), strict=True)), np.stack(g["left"]), np.stack(g["right"]), float(g["gain"].iloc[0])) for c, g in table.groupby("corpus")}
    shared = seqs.sparkSession.sparkContext.broadcast(packed)

    def decode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            paths = []
            for lang, tokens in zip(pdf["lang"], pdf["tokens"], strict=True):
                known = shared.value.get(lang)
                if known is None:
                    paths.append([0] * len(tokens))
                    continue
                vocab, left, right, gain = known
                keys = np.array([[vocab.get(k, -1) for k in ks] for ks in keys_of(tokens)], dtype=np.int64)
                paths.append(K.Fit(left=left, right=right, scale=gain).decode(keys).tolist())
            yield pd.DataFrame({"seq_id": pdf["seq_id"], "lang": pdf["lang"], "pred": paths})

    return seqs.select("seq_id", "lang", "tokens").mapInPandas(decode, "seq_id string, lang string, pred array<int>")


def predict_joined(seqs: DataFrame, model: DataFrame) -> DataFrame:
    """The same by shuffles alone: potentials of a position are the sum of its keys' outer
    products, a sequence's potentials meet in one row, and a kernel decodes rows. Sequences without
    potentials (no key or no language in the model) get the path of zeros, as by broadcast."""
    from ..functions.text import features

    f = features(seqs).select("seq_id", "lang", "pos", "key")
    m = model.select(F.col("corpus").alias("lang"), "key", "left", "right", "gain")
    outer = F.flatten(F.transform("left", lambda x: F.transform("right", lambda y: x * y * F.col("gain"))))
    cell = f.join(m, ["lang", "key"]).select("seq_id", "lang", "pos", F.posexplode(outer).alias("cell", "v"))
    pots = cell.groupBy("seq_id", "lang", "pos", "cell").agg(F.sum("v").alias("v")).groupBy("seq_id", "lang", "pos").agg(F.transform(F.array_sort(F.collect_list(F.struct("cell", "v"))), lambda x: x["v"]).alias("v"))
    found = pots.groupBy("seq_id").agg(F.collect_list(F.struct("pos", "v")).alias("rows"))
    rows = seqs.select("seq_id", "lang", F.size("tokens").alias("n")).join(found, "seq_id", "left")

    def decode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            paths = []
            for rows, n in zip(pdf["rows"], pdf["n"], strict=True):
                p = np.zeros((n, 4, 5))
                for r in rows if rows is not None else ():
                    p[r["pos"] - 1] = np.array(r["v"]).reshape(4, 5)
                paths.append(K.viterbi(p).tolist())
            yield pd.DataFrame({"seq_id": pdf["seq_id"], "lang": pdf["lang"], "pred": paths})

    return rows.mapInPandas(decode, "seq_id string, lang string, pred array<int>")


#: Training sequences of a shard of the parallel learner.
SHARD_SEQUENCES = 5_000


def parallel_fit(seqs: DataFrame, shards: int | None = None, epochs: int = 1, merge: str = "sum") -> DataFrame:
    """Shards of the training sequences (as many as their number calls for, unless given) run the
    dual learner apart; their accumulators are added
    (or averaged) by key, and each key's block gives its own leading pair. corpus, key, sigma,
    left, right; the largest sigma of a corpus is the gain of its merged dual state."""
    shards = shards or max(1, -(-seqs.where("split = 'train'").count() // SHARD_SEQUENCES))
    rows = seqs.where("split = 'train'").withColumn("shard", F.pmod(F.xxhash64("doc_id"), F.lit(shards)))

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["doc_id", "sent_no", "part"])
        vocab: dict[str, int] = {}
        data = encode(pdf["tokens"], pdf["gold"], vocab, True)
        m = K.fit_rank1(data, len(vocab), 4, K.Settings(epochs=epochs))
        at = np.argwhere(m.g != 0)
        names = list(vocab)
        return pd.DataFrame({"corpus": key[0], "key": [names[i] for i in at[:, 0]], "c": at[:, 1], "p": at[:, 2], "v": m.g[tuple(at.T)]})

    parts = rows.groupBy(F.col("lang").alias("corpus"), "shard").applyInPandas(run, "corpus string, key string, c int, p int, v double")
    total = parts.groupBy("corpus", "key", "c", "p").agg((F.sum("v") / F.lit(shards if merge == "mean" else 1)).alias("v")).where("v <> 0")

    def pairs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for cells in pdf["cells"]:
                g = np.zeros((4, 5))
                for x in cells:
                    g[x["c"], x["p"]] = x["v"]
                u, s, vt = np.linalg.svd(g)
                out.append((float(s[0]), u[:, 0].tolist(), vt[0].tolist()))
            yield pd.DataFrame({"corpus": pdf["corpus"], "key": pdf["key"], "sigma": [o[0] for o in out], "left": [o[1] for o in out], "right": [o[2] for o in out]})

    blocks = total.groupBy("corpus", "key").agg(F.collect_list(F.struct("c", "p", "v")).alias("cells"))
    return blocks.mapInPandas(pairs, "corpus string, key string, sigma double, left array<double>, right array<double>")
