"""Streams against their batch twins; tagged lines and models against round trips."""

from pathlib import Path

import pytest
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
needs_tables = pytest.mark.skipif(not Path(SF).is_dir(), reason="no test tables")


@needs_tables
def test_stream_learns_as_the_batch_twin(spark, tmp_path):
    from rankloom.streaming import rounds as R

    raw = spark.read.parquet(f"{SF}/events.parquet").where("user_id < 20")
    cut = raw.agg(F.percentile_approx(F.unix_micros(F.col("ts").cast("timestamp")), 0.5)).first()[0]
    when = F.unix_micros(F.col("ts").cast("timestamp"))
    # one file a half, in time order; the second repeats rows of the first
    raw.where(when <= cut).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = R.event_stream(spark, str(tmp_path / "in"), raw.schema, "3650 days")
    go = lambda: R.learn(stream).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "check")).trigger(availableNow=True).start().awaitTermination()
    go()
    raw.where(when > cut).union(raw.where(when <= cut).limit(5)).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    go()
    got = {r["event_id"]: tuple(r) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    want = {r["event_id"]: tuple(r) for r in R.learn_batch(raw).collect()}
    assert got and got == want
    per = R.tumbling(spark.read.parquet(str(tmp_path / "out"))).agg(F.sum("n"), F.sum("mistakes")).first()
    assert per[0] == len(want) and per[1] == sum(r[5] for r in want.values())


def test_late_events_are_not_learnt_from():
    import numpy as np
    from rankloom.streaming.rounds import Learner

    a = Learner()
    a.play(100, np.array([1, 9, 25, 41]))
    before = a.state()
    assert a.play(50, np.array([1, 9, 25, 41])) == (1, 1, True) and a.state() == before
    assert Learner(a.state()).state() == before


def test_tagged_lines_round_trip(spark, tmp_path):
    from rankloom.sources.tagged import TaggedLines, read_tagged, write_tagged

    rows = [(["a", "bc", "ü"], ["B", "I", "O"]), (["x"], ["S"]), ([], []), (["d", "d"], ["B", "B"])]
    df = spark.createDataFrame(rows, "tokens array<string>, labels array<string>").repartition(2)
    write_tagged(df, str(tmp_path / "t"))
    want = sorted((tuple(t), tuple(y)) for t, y in rows if t)
    assert sorted((tuple(r["tokens"]), tuple(r["labels"])) for r in read_tagged(spark, str(tmp_path / "t")).collect()) == want
    spark.dataSource.register(TaggedLines)
    named = spark.read.format("tagged_lines").option("path", str(tmp_path / "t")).load()
    assert sorted((tuple(r["tokens"]), tuple(r["labels"])) for r in named.collect()) == want


def test_model_round_trip(spark, tmp_path):
    from rankloom.operators.training import MODEL_SCHEMA
    from rankloom.sources.models import load_model, save_model

    m = spark.createDataFrame([("en", "k", [1.0, 2.0], [0.5], 3.0), ("de", "k", [0.0, 1.0], [1.0], 1.0)], MODEL_SCHEMA)
    for version in (1, 1, 2):
        save_model(m, str(tmp_path / "m"), version)
    assert sorted(map(tuple, load_model(spark, str(tmp_path / "m"), 1).collect())) == sorted(map(tuple, m.collect()))


def test_chunk_labels_and_spans(spark):
    from rankloom.functions import chunks as C
    from rankloom.operators import training

    docs = spark.createDataFrame([(2, "en", "The cat is. on mail a@b.com now\n\nsee LICENSE file"), (3, None, "the 10.0.0.1 x"), (4, "en", None), (5, "en", "")], "doc_id long, lang string, text string")
    s = C.sequences(docs)
    got = {r["seq_id"]: list(r["gold"]) for r in s.collect()}
    assert got == {"2:1:0": [1, 2, 7, 3, 4, 13, 0], "2:3:0": [21, 22, 22], "3:1:0": [0, 15, 0]}
    spans = {(r["seq_id"], r["kind"], r["start"] - 1, r["end"] - 1) for r in C.spans(C.positions(s)).collect()}
    import numpy as np

    assert spans == {(k, *x) for k, v in got.items() for x in training.chunk_spans(np.array(v))}
    long = spark.createDataFrame([(1, "en", "w " * 250)], docs.schema)
    assert [len(r["tokens"]) for r in C.sequences(long).orderBy("part").collect()] == [100, 100, 50]


@needs_tables
def test_stream_pairs_as_the_batch_join(spark, tmp_path):
    from pyspark.sql import functions as F
    from rankloom.plans import QUERIES
    from rankloom.streaming import rounds as R

    sf = "/root/testdata/sf0.001"
    raw = spark.read.parquet(f"{sf}/events.parquet")
    raw.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(raw.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "3650 days")
    pairs = R.pair_stream(stream.where("event_type = 'click'"), stream.where("event_type = 'purchase'"))
    pairs.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "check")).trigger(availableNow=True).start().awaitTermination()
    got = {(r["first_id"], r["second_id"]) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got == {tuple(r) for r in QUERIES["join_interval"](spark, sf).select("click_id", "purchase_id").collect()} and got
