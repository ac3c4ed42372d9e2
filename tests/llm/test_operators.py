"""Edge cases and brute force for the training-data operators."""

import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankloom.llm import exactdedup, jaccardjoin, katz, linededup, mixing, packing, quality, sharding, substrings

ROWS = [(1, "a b c d e f g\nx", "en", "s"), (2, None, None, None), (3, "", "en", "s"), (4, "a b c d e f g\nx", "en", "s"), (4, "a b c d e f g\nx", "en", "s"), (5, "word " * 400, "de", "t"), (None, "zz", "en", "s")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string").withColumn("size", F.lit("clash")).withColumn("n", F.lit(1))


def test_jump_moves_only_into_the_new_shard():
    keys = np.arange(20_000, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    a, b = sharding.jump(keys, 40), sharding.jump(keys, 41)
    assert set(b[a != b]) == {40} and abs((a != b).mean() - 1 / 41) < 0.005
    assert np.bincount(a, minlength=40).min() > 380


def test_shards_and_slots(docs):
    rows = sharding.assign(docs, 3).collect()
    assert len(rows) == len(ROWS)
    for shard in {r["shard"] for r in rows}:
        assert sorted(r["slot"] for r in rows if r["shard"] == shard) == list(range(sum(r["shard"] == shard for r in rows)))
    assert sharding.assign(docs.limit(0), 3).count() == 0
    one = next(r for r in rows if r["doc_id"] == 1)
    assert one["text_crc32"] == zlib.crc32(ROWS[0][1].encode()) and one["size"] == len(ROWS[0][1]) + 16


def test_best_fit_matches_plain_search():
    lengths = sorted(np.random.default_rng(1).integers(1, 30, 200).tolist(), reverse=True)
    window, offset = packing.best_fit(np.array(lengths), 30)
    room = {}
    for n, w in zip(lengths, window, strict=True):
        fits = [r for r in room.values() if r >= n]
        assert (w in room) == bool(fits) and (not fits or room[w] == min(fits))
        room[w] = room.get(w, 30) - n
    assert min(room.values()) >= 0 and (offset >= 0).all()


def test_duels_keep_words_and_leave_one_at_most():
    rng = np.random.default_rng(2)
    p, size = rng.random(300), rng.integers(1, 500, 300).astype(float)
    size[::-1].sort()
    q = mixing.duel(p, size, rng.integers(1, 1 << 60, 300), 3)
    assert ((q > 1e-6) & (q < 1 - 1e-6)).sum() <= 1 and np.isclose((p * size).sum(), (q * size).sum())


def test_mixture_rows(docs):
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(ROWS) and all(0 <= r["copies"] <= 3 for r in rows)
    assert mixing.mix(docs.limit(0)).count() == 0


def test_line_dedup(docs):
    got = {r["doc_id"]: r for r in linededup.clean(docs, min_docs=2).collect()}
    assert got[1]["_kept"] == "" and got[1]["_n_dropped"] == 2 and got[2]["_n_lines"] == 1 and got[5]["_kept"] is None
    assert linededup.clean(docs.limit(0)).count() == 0


def test_runs_compact_and_settle(spark):
    runs = linededup.LineRuns(spark, min_docs=2, fan_in=2)
    batch = spark.createDataFrame([(1, 7, 8), (2, 9, 9)], "_id long, h1 long, h2 long")
    for _ in range(4):
        runs.append(batch)
    assert [len(x) for x in runs.levels][-1] == 1 and {r["h1"] for r in runs.settled().collect()} == {7, 9}


def test_quality_rules(spark, docs):
    labels = spark.createDataFrame([(1, 1), (5, None)], "doc_id long, quality int")
    rows = quality.judge(docs, labels).collect()
    assert len(rows) == len(ROWS)
    five = next(r for r in rows if r["doc_id"] == 5)
    assert five["n_words"] == 400 and five["n_repeat_words"] == 400 and five["base_failed"]
    p = spark.range(1).select(quality.binomial_tail(F.lit(1), F.lit(100), 0.05).alias("p")).first()["p"]
    assert abs(p - (0.95**100 + 100 * 0.05 * 0.95**99)) < 1e-9


def test_near_duplicates_against_brute_force(spark):
    rng = np.random.default_rng(4)
    base = [[f"w{x}" for x in rng.integers(0, 500, 120)] for _ in range(6)]
    texts = [" ".join(w if rng.random() > rate else "new" for w in base[i % 6]) for i, rate in enumerate([0.0, 0.01, 0.02, 0.03] * 15)] + [None, "", "a b", "A B"]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sets = []
    for t in texts:
        w = (t or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    parent = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = parent[i], parent[j]
                parent = [min(a, b) if x in (a, b) else x for x in parent]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccardjoin.near_duplicates(d).collect()}
    assert got == {i: (len(sets[i]), parent[i]) for i in range(len(texts))}


def test_substrings_and_katz_and_exact(spark, docs):
    got = {r["doc_id"]: r for r in substrings.remove_repeats(docs).collect()}
    assert got[5]["n_removed"] == 400 and got[1]["n_removed"] == 0 and got[2]["n_words"] == 0
    held = katz.held_out()
    m = katz.fit(docs)
    rows = katz.score(docs, m, held).collect()
    assert len(rows) == len(ROWS) and all(np.isfinite(r["score"]) and r["n_tokens"] >= 1 for r in rows)
    lv = m.levels
    p = np.where(np.isfinite(lv.seen), 10.0**lv.seen.astype(float), 10.0 ** (lv.weight[:, None] + lv.lower[None, :]))
    p[:, katz.START] = 0
    assert np.allclose(p.sum(axis=1), 1, atol=1e-5)


def test_exact_dedup_of_a_path(spark, docs, tmp_path):
    docs.write.parquet(str(tmp_path / "d"))
    got = exactdedup.dedup_path(spark, str(tmp_path / "d")).collect()
    assert len(got) == len(ROWS)
    assert {r["keep_id"] for r in got if r["doc_id"] in (1, 4)} == {4} and {r["keep_id"] for r in got if r["doc_id"] in (2, 3)} == {3}


def test_katz_scores_every_pair_of_words_against_plain_counts(spark):
    rng = np.random.default_rng(6)
    # 3,000 words, each after a few of its own: no list of frequent words holds the pairs
    texts = [" ".join(f"w{x} v{x % 7 if rng.random() < 0.8 else x % 11}" for x in rng.zipf(1.3, 40) % 3000) for _ in range(150)] + [None, "w1 unheard w2"]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    train = [(t or "").split() for t in texts[:150]]
    uni, bi = Counter(), Counter()
    for t in train:
        uni.update([*t, "$"])
        bi.update(zip(["^", *t], [*t, "$"], strict=True))
    tokens, follow = sum(uni.values()), Counter()
    for (h, _), n in bi.items():
        follow[h] += n

    def factors(counts):
        n = Counter(counts.values())
        common = 6 * n[6] / n[1]
        ratio = {r: ((r + 1) * n[r + 1] / (r * n[r]) - common) / (1 - common) for r in range(1, 6) if common < 1 and n[r] and n[r + 1]}
        return {r: x for r, x in ratio.items() if 0 < x <= 1}

    d1, d2 = factors(uni), factors(bi)
    low = {w: n * d1.get(n, 1) / tokens for w, n in uni.items()}
    unseen = 1 - sum(low.values())
    p, weight = {}, {}
    for h, n in follow.items():
        mine = {w: c * d2.get(c, 1) / n for (g, w), c in bi.items() if g == h}
        scale = n / (n + 1) if sum(mine.values()) >= 1 - 1e-12 else 1
        p |= {(h, w): x * scale for w, x in mine.items()}
        weight[h] = (1 - scale * sum(mine.values())) / (1 - sum(low[w] for w in mine))
    want = []
    for t in texts:
        w = (t or "").split()
        want.append(sum(np.log10(p[x] if x in p else weight.get(x[0], 1) * low.get(x[1], unseen)) for x in zip(["^", *w], [*w, "$"], strict=True)))
    for few in ({}, {"lookup_words": 20, "lookup_pairs": 20}):
        m = katz.fit(d.where("doc_id < 150"), **few)
        got = {r["doc_id"]: r["score"] for r in katz.score(d, m, F.lit(False)).collect()}
        assert np.allclose([got[i] for i in range(len(texts))], want)


def test_no_link_of_short_sets_is_lost_for_empty_parts(spark):
    # pairs of 27 shingles that share 24 of 30: some have parts empty on one side only
    rows = []
    for i in (486, 731, 2141, 2218, 2362, 4168, 7006, 7730, *range(40)):
        w = [f"p{i}x{j}" for j in range(31)]
        rows += [(2 * i, " ".join(w)), (2 * i + 1, " ".join(w[:28] + [f"p{i}a{j}" for j in range(3)]))]
    got = jaccardjoin.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == 96 and all(r["n_shingles"] == 27 and r["component_id"] == r["doc_id"] // 2 * 2 for r in got)


def test_quality_rules_judge_strata_of_a_hundred_labels(spark):
    rng = np.random.default_rng(8)
    text = lambda i, bad: " ".join(("#" * 6 if bad else "") + f"w{x}" for x in rng.integers(0, 9999, 30)) + f" {i}"
    rows = [(4 * i + k, text(i, i >= 100), lang) for i in range(110) for k, lang in enumerate(("en", "de", "fr", None))]
    labels = spark.createDataFrame([(r[0], int(r[0] < 400)) for r in rows], "doc_id long, quality int")
    got = quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string"), labels).collect()
    assert len(got) == 440 and all(r["kept"] == (r["doc_id"] < 400) for r in got)


def test_katz_without_training_texts_or_rows(spark, docs):
    m = katz.fit(docs.limit(0))
    rows = katz.score(docs, m, F.lit(False)).collect()
    assert len(rows) == len(ROWS) and all(r["n_known"] == 0 and r["train_tokens"] == 0 for r in rows)
    assert all(np.isclose(r["score"], r["n_tokens"] * np.log10(0.5)) for r in rows)
    assert katz.score(docs.limit(0), katz.fit(docs), F.lit(False)).count() == 0


def test_katz_base_columns_against_plain_counts(spark, docs):
    held = katz.held_out()
    texts = [(r[0], (r[1] or "").split()) for r in ROWS]
    learnt = Counter(w for i, t in texts for w in [*t, "$"] if zlib.crc32(str("" if i is None else i).encode()) % 7 != 2)
    total, kinds = sum(learnt.values()), len(learnt)
    want = sorted((str(i), len(t) + 1, sum(learnt[w] > 0 for w in [*t, "$"]), round(sum(np.log10((learnt[w] + 1) / (total + kinds + 1)) for w in [*t, "$"]), 9)) for i, t in texts)
    got = katz.score(docs, katz.fit(docs.where(~held), lookup_words=2, lookup_pairs=1, bucket_tokens=50), held).collect()
    assert want == sorted((str(r["doc_id"]), r["n_tokens"], r["n_known"], round(r["base_score"], 9)) for r in got)


def test_letters_are_encoded_without_the_normalizer_and_alike():
    from rankloom.llm import packing
    from rankloom.llm.queries import tokenizer_path

    words = ["erouea", "Halyha.", "ÇOÉ", "straße,", "ªº", "don't", "a1b", "5", "...", "#|", "ÿ", "日本", "İx", "éa", "Andon", "andon.", "andon"]
    encoder = packing.WordEncoder(tokenizer_path())
    got = encoder.ids([" ".join(words).encode(), b"", words[1].encode()])
    whole = [encoder.tokenizer.encode(t, add_special_tokens=False).ids for t in (" ".join(words), "", words[1])]
    assert [np.frombuffer(x, dtype="<u4").tolist() for x in got] == whole
    assert encoder.proved and encoder.plain is not None
    # a plain form that differs is given up on the first list, and the whole one's ids hold
    other = packing.WordEncoder(tokenizer_path())
    other.plain.pre_tokenizer = None
    assert other.ids([b"erouea andon"]) == encoder.ids([b"erouea andon"]) and other.plain is None


def test_katz_lookups_go_by_first_bits_and_equal_plain_ones():
    import pickle

    import numpy as np
    from rankloom.llm import katz

    rng = np.random.default_rng(6)
    near = np.arange(-40, 40)  # many keys with the same first bits, and both ends of the range
    keys = np.unique(np.concatenate([rng.integers(-(1 << 63), (1 << 63) - 1, 500), near, [-(1 << 63), (1 << 63) - 1]]))
    ask = np.concatenate([keys, keys + 1, rng.integers(-(1 << 63), (1 << 63) - 1, 500)])
    for some in (keys, keys[:1], keys[:0]):
        table = katz.Lookup(some, {"n": np.ones(len(some))})
        place, there = table.find(ask)
        want = {k: i for i, k in enumerate(some.tolist())}
        assert place.tolist() == [want.get(k, len(some) if len(some) else 0) for k in ask.tolist()]
        assert there.tolist() == [k in want for k in ask.tolist()]
        table.padded("n")
        assert not pickle.loads(pickle.dumps(table))._kept  # what a process makes isn't broadcast
    owner, key = rng.integers(0, 9, 400), rng.integers(-5, 5, 400) * (1 << 60)
    pick, times = katz._distinct(owner, key)
    got = sorted(zip(owner[pick].tolist(), key[pick].tolist(), times.tolist(), strict=True))
    pairs = list(zip(owner.tolist(), key.tolist(), strict=True))
    assert got == sorted((*p, pairs.count(p)) for p in set(pairs)) and (np.diff(owner[pick]) >= 0).all()
    assert [x.tolist() for x in katz._runs(np.array([2, 2, 5]))] == [[2, 5], [0, 0, 1]] and not len(katz._runs(owner[:0])[0])


def test_katz_parts_add_up_row_by_row(monkeypatch):
    import numpy as np
    import pyarrow as pa
    from rankloom.llm import katz

    monkeypatch.setattr(katz, "SUM_ROWS", 3)  # distinct rows are found some at a time
    rng, want, asked, parts = np.random.default_rng(8), {}, {}, []
    rows = rng.integers(-(1 << 62), 1 << 62, (20, 2))
    for _ in range(9):
        own, ref = rng.integers(0, 20, 7), np.sort(rng.integers(0, 7, 4))  # a row may be in a part twice
        value, word, times = rng.integers(0, 9, 7).astype(float), rng.integers(0, 99, 4), rng.integers(1, 4, 4)
        parts.append((0, rows[own].tobytes(), value.tobytes(), ref.astype("<u4").tobytes(), word.tobytes(), times.tobytes()))
        for i, v in zip(own, value, strict=True):
            want[tuple(rows[i])] = want.get(tuple(rows[i]), 0) + v
        for i, w, t in zip(ref, word, times, strict=True):
            asked.setdefault(tuple(rows[own[i]]), []).append((w, t))
    got = katz._add_up(pa.Table.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*parts, strict=True), katz._PART, strict=True)], schema=katz._PART)).to_pylist()
    assert {(r["r1"], r["r2"]): r["added"] for r in got} == want
    assert all(sorted(zip(r["word"], r["times"], strict=True)) == sorted(asked.get((r["r1"], r["r2"]), [])) for r in got)


def test_katz_figures_of_a_bucket_share_a_message():
    import numpy as np
    import pyarrow as pa
    from rankloom.llm import katz

    rng = np.random.default_rng(8)
    word, weight, unit = rng.integers(-(1 << 60), 1 << 60, 400), rng.normal(size=400), rng.normal(size=400)
    batches = [pa.RecordBatch.from_arrays([pa.array(x[a : a + 5]) for x in (word, weight, unit)], names=["word", "weight", "unit"]) for a in range(0, 400, 5)]
    rows = pa.Table.from_batches(katz._figures(7)(iter([batches[0].slice(0, 0), *batches]))).to_pylist()
    assert sorted(r["bucket"] for r in rows) == list(range(7)) and {r["kind"] for r in rows} == {katz.FIGURES}
    got = {}
    for r in rows:
        w = np.frombuffer(r["rare"], "<i8")
        assert (np.mod(w, 7) == r["bucket"]).all()
        got |= {int(k): tuple(v) for k, v in zip(w, np.frombuffer(r["n"], "<f8").reshape(2, -1).T, strict=True)}
    assert got == {int(k): (a, b) for k, a, b in zip(word, weight, unit, strict=True)}
    assert not list(katz._figures(7)(iter([batches[0].slice(0, 0)])))
