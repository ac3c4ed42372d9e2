"""Online protocol on a stream of events: a rank-one learner per user that predicts each event's
label before it learns from it, and windowed rates of its mistakes.

Label 0: the event comes more than six hours after the user's last one (or is the first); else 1.
The features are known before the label: type, value bucket and ``k`` of the event, hour of its
day, and the user's last label as the previous label.

``learn`` is stateful streaming: a user's factors, accumulator, gain, last event and last label
are the state. ``learn_batch`` runs the same rounds over a table. Events of a user within one
micro-batch are put in time order; an event older than the user's last learnt one, or behind the
watermark, isn't learnt from (``late`` counts the former). Repeated event identifiers within the
watermark count once. Null type, value or props are buckets of their own; rows without user or
time are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import kernel as K

GAP_MICROS = 6 * 3600 * 1_000_000
N_KEYS = 64
S = 2
STATE = "left array<double>, right array<double>, g array<double>, gain double, last long, label int"
ROUND = "event_id long, user_id long, ts timestamp, y int, pred int, loss int, late boolean"


def events(raw: DataFrame) -> DataFrame:
    """event_id, user_id, ts, micros, k0..k3: the columns that rounds need, from a table or stream."""
    bucket = lambda salt, c, n: F.pmod(F.crc32(F.concat(F.lit(salt), F.coalesce(c, F.lit("-")))), F.lit(n)).cast("int")
    ts = F.col("ts").cast("timestamp")
    return raw.where("user_id IS NOT NULL AND ts IS NOT NULL").select(
        "event_id", "user_id", ts.alias("ts"), F.unix_micros(ts).alias("micros"),
        bucket("t", F.col("event_type"), 8).alias("k0"),
        (8 + bucket("k", F.get_json_object("props", "$.k"), 16)).alias("k1"),
        (24 + F.coalesce(F.least(F.greatest(F.floor(F.log2(F.abs("value") + 1)), F.lit(0)), F.lit(14)), F.lit(15)).cast("int")).alias("k2"),
        (40 + F.hour(ts)).alias("k3"),
    )


def event_stream(spark: SparkSession, path: str, schema, delay: str = "1 day", files: int = 8) -> DataFrame:
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
    return events(raw).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


class Learner:
    """One user's rounds; state goes in and out as plain lists."""

    def __init__(self, state: tuple | None = None, floor: float = 1.0, steps: int = 4):
        self.floor, self.steps = floor, steps
        if state is None:
            p, q = K.constant_factors(N_KEYS, S)
            state = (p, q, np.zeros((N_KEYS, S, S + 1)), floor, None, S)
        p, q, g, self.gain, self.last, self.label = state
        self.p = np.array(p, dtype=float).reshape(N_KEYS, S)
        self.q = np.array(q, dtype=float).reshape(N_KEYS, S + 1)
        self.g = np.array(g, dtype=float).reshape(N_KEYS, S, S + 1)

    def state(self) -> tuple:
        return self.p.ravel().tolist(), self.q.ravel().tolist(), self.g.ravel().tolist(), float(self.gain), self.last, int(self.label)

    def play(self, micros: int, keys: np.ndarray) -> tuple[int, int, bool]:
        """(label, prediction, late) of an event; a mistake updates the factors."""
        if self.last is not None and micros < self.last:
            return 1, 1, True
        y = 0 if self.last is None or micros - self.last > GAP_MICROS else 1
        pred = int(np.argmax(self.p[keys].T @ self.q[keys, self.label]))
        if pred != y:
            d = np.zeros((len(keys), S, S + 1))
            d[:, y, self.label], d[:, pred, self.label] = 1.0, -1.0
            self.g[keys] += d
            dp, dq, _ = K.delta_step(self.g[keys], d, self.p[keys], self.q[keys], self.gain, 1.0, self.steps)
            self.p[keys] += dp
            self.q[keys] += dq
            self.p /= max(float(np.linalg.norm(self.p)), 1e-300)
            self.q /= max(float(np.linalg.norm(self.q)), 1e-300)
            self.gain = max(self.floor, float(K.block_sigmas(self.g).max()))
        self.last, self.label = micros, y
        return y, pred, False


def _play(learner: Learner, pdf: pd.DataFrame) -> pd.DataFrame:
    pdf = pdf.sort_values(["micros", "event_id"])
    keys = pdf[["k0", "k1", "k2", "k3"]].to_numpy(dtype=np.int64)
    got = [learner.play(int(m), k) for m, k in zip(pdf["micros"], keys, strict=True)]
    out = pdf[["event_id", "user_id", "ts"]].copy()
    out["y"], out["pred"], out["late"] = [g[0] for g in got], [g[1] for g in got], [g[2] for g in got]
    out["loss"] = (out["y"] != out["pred"]).astype("int32")
    return out[["event_id", "user_id", "ts", "y", "pred", "loss", "late"]]


def learn(stream: DataFrame) -> DataFrame:
    """Rounds of a stream of ``events``, in append mode."""

    def step(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        learner = Learner(state.get if state.exists else None)
        out = _play(learner, pd.concat(list(batches)))
        state.update(learner.state())
        yield out

    return stream.groupBy("user_id").applyInPandasWithState(step, ROUND, STATE, "append", "NoTimeout")


def learn_batch(table: DataFrame) -> DataFrame:
    """The same rounds over a table: one group a user."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return _play(Learner(), pdf)

    return events(table).dropDuplicates(["event_id"]).groupBy("user_id").applyInPandas(run, ROUND)


def tumbling(rounds: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Mistakes by window (sliding if ``slide`` is given); late rows are counted apart."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return rounds.groupBy(w.alias("w")).agg(F.count_if(~F.col("late")).alias("n"), F.sum("loss").alias("mistakes"), F.count_if("late").alias("late")).select(F.col("w.start").alias("start"), "n", "mistakes", "late")


def sessions(rounds: DataFrame, gap: str = "12 hours") -> DataFrame:
    return rounds.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("loss").alias("mistakes")).select("user_id", F.col("w.start").alias("start"), "n", "mistakes")


def score_stream(stream: DataFrame, models: DataFrame) -> DataFrame:
    """Stream-static join: each event with the model rows of its user, unknown users kept."""
    return stream.join(models, "user_id", "left")


def pair_stream(first: DataFrame, second: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: rows of ``second`` of the same user at most ``within`` after a
    row of ``first``. Both sides need a watermark on ts, which bounds what each keeps as state."""
    a = first.select(F.col("event_id").alias("first_id"), F.col("user_id").alias("first_user"), F.col("ts").alias("first_ts"))
    b = second.select(F.col("event_id").alias("second_id"), "user_id", "ts")
    near = (F.col("first_user") == F.col("user_id")) & (F.col("ts") >= F.col("first_ts")) & (F.col("ts") <= F.col("first_ts") + F.expr(f"INTERVAL {within}"))
    return a.join(b, near).select("first_id", "second_id", "user_id", "first_ts", "ts")
