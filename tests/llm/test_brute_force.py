"""Operators and pipeline stages against plain Python on small tables."""

import math
import re
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankloom.llm import exactdedup, jaccardjoin, langid, linededup, mixing, packing, quality, sharding, substrings

SF = "/root/testdata/sf0.001"
tables = pytest.mark.skipif(not Path(SF).is_dir(), reason="no test tables")
WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def words(text):
    return WORD.findall(text or "")


@tables
def test_base_columns_of_the_quality_rules(documents):
    odd = documents.sparkSession.createDataFrame([(-1, None, "en"), (-2, "", None), (-3, "a " * 5000 + "\n\n#\n#", "en"), (-4, "É x | y\ty", "fr")], "doc_id long, text string, lang string")
    some = documents.select("doc_id", "text", "lang").unionByName(odd)
    got = {r["doc_id"]: r for r in quality.measure(some).collect()}
    for doc_id, text in some.select("doc_id", "text").collect():
        w = words(text)
        grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        often = Counter(grams)
        covered = {i + j for i, g in enumerate(grams) if often[g] > 1 for j in range(5)}
        inked = [x for x in (text or "").split("\n") if words(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(inked) - len(set(inked)), len(covered))
        r = got[doc_id]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want, doc_id
        assert r["base_failed"] == (len(w) < 10 or 100 * len(covered) > 20 * len(w))


def test_binomial_bounds_and_the_risk_of_a_stratum(spark):
    cases = [(k, n) for n in (1, 20, 86, 400) for k in range(0, min(n, 40), 3)]
    tail = spark.createDataFrame(cases, "k long, n long").select("k", "n", quality.binomial_tail(F.col("k"), F.col("n"), 0.05).alias("p")).collect()
    for k, n, p in tail:
        exact = sum(math.comb(n, i) * 0.05**i * 0.95 ** (n - i) for i in range(k + 1))
        assert p == 1.0 if k >= n * 0.05 else abs(p - exact) < 1e-9
    # 300 strata whose good documents have random metrics: the true rejection of the admitted cutoff
    # may exceed the risk in a share of delta of all runs; tested alone, each stratum is a run
    rng = np.random.default_rng(5)
    rule = (quality.Rule("r", "metric", tuple(1 - x for x in (0.005, 0.01, 0.02, 0.03, 0.05, 0.08, 0.12))),)
    rows = [(s * 1000 + i, str(s), float(x), False) for s in range(300) for i, x in enumerate(rng.random(250))]
    measured = spark.createDataFrame(rows, "doc_id long, stratum string, metric double, base_failed boolean")
    labels = measured.select("doc_id", F.lit(1).alias("quality"))
    table = quality.calibrate(measured, labels, rules=rule, risk=0.05, delta=0.1 * 300).where("n = 250")  # level 0.1 for each
    cuts = [r["cut_r"] for r in quality.thresholds(table, rule).collect()]
    bad = sum(c is not None and 1 - c > 0.05 for c in cuts)
    assert sum(c is not None for c in cuts) > 200 and bad <= 0.1 * 300 + 3 * math.sqrt(300 * 0.1 * 0.9)


@tables
def test_shards_against_the_scalar_hash(documents):
    def scalar(key, n):
        b, j = -1, 0
        while j < n:
            b, key = j, (key * 2862933555777941757 + 1) & (2**64 - 1)
            j = int((b + 1) * (2**31 / ((key >> 33) + 1)))
        return b

    keys = {r[0]: r[1] & (2**64 - 1) for r in documents.select("doc_id", F.xxhash64("doc_id")).collect()}
    texts = {r[0]: (r[1] or "").encode() for r in documents.select("doc_id", "text").collect()}
    slots = defaultdict(list)
    for r in sharding.assign(documents, 40).collect():
        k = keys[r["doc_id"]]
        assert (r["shard"], r["grown_shard"]) == (scalar(k, 40), scalar(k, 41))
        assert (r["size"], r["text_crc32"]) == (len(texts[r["doc_id"]]) + 16, zlib.crc32(texts[r["doc_id"]]))
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and sum(map(len, slots.values())) == len(keys)


def test_written_shards_hold_every_row(spark, tmp_path):
    docs = spark.createDataFrame([(i, f"t{i}", "x") for i in range(200)] + [(None, None, None)], "doc_id long, text string, extra string")
    sharding.write_shards(docs, str(tmp_path / "s"), 7)
    back = spark.read.parquet(str(tmp_path / "s"))
    want = {(r["doc_id"], r["shard"]) for r in sharding.assign(docs, 7).collect()}
    assert {(r["doc_id"], r["shard"]) for r in back.collect()} == want and back.count() == 201


@tables
def test_pieces_and_sequences_against_the_tokenizer(spark, documents, monkeypatch):
    from rankloom.llm.queries import tokenizer_path
    from tokenizers import Tokenizer

    monkeypatch.setattr(packing, "CACHE_WORDS", 300)  # both halves of the memory are used
    odd = [(-1, None), (-2, ""), (-3, "Ünïcode, words; ... 日本語 x"), (-4, "word " * 9000), (-4, "word " * 9000)]
    some = spark.createDataFrame(odd, "doc_id long, text string").unionByName(documents.select("doc_id", "text"))
    tok = Tokenizer.from_file(tokenizer_path())
    want = Counter()
    for doc_id, text in some.collect():
        ids = [*tok.encode(text or "", add_special_tokens=False).ids, 1]
        for s in range(0, len(ids), 2048):
            part = np.array(ids[s : s + 2048], dtype="<u4")
            want[doc_id, s, len(part), zlib.crc32(part.tobytes()), len(ids)] += 1
    rows = packing.pack_documents(some, tokenizer_path()).collect()
    assert Counter((r["doc_id"], r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]) for r in rows) == want
    held = defaultdict(list)
    for r in rows:
        held[r["sequence_id"]].append((r["offset"], r["length"]))
    for spans in held.values():
        spans.sort()
        assert [o for o, _ in spans] == [sum(n for _, n in spans[:i]) for i in range(len(spans))] and sum(n for _, n in spans) <= 2048
    assert len(held) <= -(-sum(n for s in held.values() for _, n in s) // 2048) * 1.02 + 1


def test_written_sequences_read_back(spark, tmp_path):
    from rankloom.llm.queries import tokenizer_path
    from tokenizers import Tokenizer

    docs = spark.createDataFrame([(1, "one two three"), (2, None), (3, "four " * 3000)], "doc_id long, text string")
    packing.write_sequences(docs, str(tmp_path / "q"), tokenizer_path())
    tok, got = Tokenizer.from_file(tokenizer_path()), defaultdict(dict)
    for r in spark.read.parquet(str(tmp_path / "q")).collect():
        ids = np.frombuffer(r["ids_le32"], "<u4")
        for s in r["spans"]:
            got[s["doc_id"]][s["start"]] = ids[s["offset"] : s["offset"] + s["length"]].tolist()
    for doc_id, text in docs.collect():
        assert sum((got[doc_id][s] for s in sorted(got[doc_id])), []) == [*tok.encode(text or "", add_special_tokens=False).ids, 1]


def plain_targets(sizes):
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(sorted(sizes, key=lambda s: (s is None, s or "")))}
    total, target, free = sum(sizes.values()), {}, set(sizes)
    while free:
        rest = total - sum(target.values())
        over = {s for s in free if rest * weight[s] / sum(weight[t] for t in free) > 3 * sizes[s]}
        if not over:
            target |= {s: rest * weight[s] / sum(weight[t] for t in free) for s in free}
            break
        target |= {s: 3.0 * sizes[s] for s in over}
        free -= over
    return target


@tables
def test_mixture_against_plain_targets(spark, documents, monkeypatch):
    monkeypatch.setattr(mixing, "BLOCK_ROWS", 40)  # some levels of the reduction tree
    monkeypatch.setattr(mixing, "FAN_IN", 2)
    some = documents.select("doc_id", "text", F.when(F.col("doc_id") % 11 != 0, F.col("source")).alias("source"))
    got = mixing.mix(some).collect()
    sizes, longest, taken = Counter(), Counter(), Counter()
    by_id = {r["doc_id"]: len(words(r["text"])) for r in some.collect()}
    for r in got:
        assert r["size"] == by_id[r["doc_id"]] and 0 <= r["copies"] <= 3
        sizes[r["source"]] += r["size"]
        taken[r["source"]] += r["copies"] * r["size"]
        longest[r["source"]] = max(longest[r["source"]], r["size"])
    target = plain_targets(sizes)
    for r in got:
        assert abs(r["target"] - target[r["source"]]) < 1e-6 * max(1, target[r["source"]]) and r["source_size"] == sizes[r["source"]]
    assert all(abs(taken[s] - target[s]) <= longest[s] + 1e-6 for s in sizes)
    assert sorted((r["doc_id"], r["copies"]) for r in got) == sorted((r["doc_id"], r["copies"]) for r in mixing.mix(some.repartition(7)).collect())


@tables
def test_languages_of_held_out_documents(documents):
    net = langid.fit(documents)
    odd = documents.sparkSession.createDataFrame([(-1, None, None), (-2, "", "en"), (-3, "12 34 !?", "en"), (-4, "the of and to " * 60_000, None)], "doc_id long, text string, lang string")
    told = langid.predict(documents.select("doc_id", "text", "lang").unionByName(odd).withColumn("held_out", langid.held_out()), net, carry=("held_out", "lang")).collect()
    by_id = {r["doc_id"]: r for r in told}
    assert all(by_id[i]["lang_pred"] == "und" and by_id[i]["score"] == 0 for i in (-1, -2, -3)) and by_id[-4]["lang_pred"] in net.labels
    held = [r for r in told if r["held_out"] and r["lang"] and r["lang_pred"] != "und" and r["doc_id"] >= 0]
    assert len(held) > 20 and sum(r["lang_pred"] == r["lang"] for r in held) >= 0.95 * len(held)
    assert all(0 <= r["score"] <= 1 for r in told) and all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in told)
    assert all(r["lang_pred"] == "und" for r in langid.predict(documents, langid.fit(documents.withColumn("lang", F.lit(None).cast("string")))).limit(5).collect())


def test_network_learns_byte_patterns():
    rng = np.random.default_rng(1)
    x = rng.integers(97, 123, (900, langid.WINDOW)).astype(np.uint8)
    y = np.arange(900) % 2
    for row, label in zip(x, y, strict=True):
        for at in rng.integers(0, langid.WINDOW - 4, 12):
            row[at : at + 3] = np.frombuffer(b"qzx" if label else b"vkw", dtype=np.uint8)
    net = langid.train(x[:800], y[:800], ["a", "b"])
    act = np.maximum(langid.pooled(net.tables(), x[800:]) + net.bias, 0)
    assert ((act @ net.out + net.out_bias).argmax(axis=1) == y[800:]).mean() > 0.9


def test_state_of_exact_dedup_lasts_over_batches_and_runs(spark, tmp_path):
    path = tmp_path / "d"
    rows = [[(1, "Same"), (2, "other")], [(3, "same"), (4, None)], [(5, ""), (6, "SAME")]]
    put = lambda part: spark.createDataFrame(part, "doc_id long, text string").coalesce(1).write.mode("append").parquet(str(path))
    for part in rows[:2]:
        put(part)
    one = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exactdedup.dedup_path(spark, str(path), files_at_once=1).collect()}
    assert one == {1: (3, 2, False), 2: (2, 1, True), 3: (3, 2, True), 4: (4, 1, True)}
    arrivals = lambda: spark.readStream.schema("doc_id long, text string").option("maxFilesPerTrigger", 1).parquet(str(path))
    state, out = str(tmp_path / "state"), str(tmp_path / "out")
    exactdedup.run_stream(arrivals(), state, out)
    put(rows[2])
    exactdedup.run_stream(arrivals(), state, out)  # only the new file is read; older digests are hit
    docs = spark.read.parquet(str(path))
    two = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exactdedup.decide(docs, exactdedup.state_table(spark, out)).collect()}
    assert two == {1: (6, 3, False), 2: (2, 1, True), 3: (6, 3, False), 4: (5, 2, False), 5: (5, 2, True), 6: (6, 3, True)}


def test_lines_against_plain_counts(spark):
    rng = np.random.default_rng(3)
    texts = ["\n".join(f" Line {rng.integers(0, 12)}\t" if rng.random() < 0.5 else f"own {i} {j}" for j in range(rng.integers(1, 9))) for i in range(40)] + [None, "", "\n\n", " \n" * 5000 + "Line 1\n" * 5000]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    key = lambda x: re.sub(r"^[ \t-\r]+|[ \t-\r]+$", "", x).lower()
    found = Counter(k for t in texts for k in {key(x) for x in (t or "").split("\n")} if k)
    got = {r["doc_id"]: r for r in linededup.clean(docs).collect()}
    for i, t in enumerate(texts):
        split = (t or "").split("\n")
        stay = [x for x in split if not key(x) or found[key(x)] < 10]
        assert (got[i]["_n_lines"], got[i]["_n_dropped"]) == (len(split), len(split) - len(stay))
        assert (got[i]["_kept"] if got[i]["_kept"] is not None else t or "") == "\n".join(stay)


def test_repeated_passages_against_plain_windows(spark):
    rng = np.random.default_rng(9)
    pool = [f"w{x}" for x in rng.integers(0, 4000, 400)]
    texts = []
    for i in range(30):
        own = [f"o{i}x{j}" for j in range(30)]
        a, n = int(rng.integers(0, 300)), int(rng.integers(20, 90))
        texts.append(" ".join(own[:15] + pool[a : a + n] + own[15:]))
    texts += [None, "", "z " * 200]
    w = [words(t) for t in texts]
    often = Counter(tuple(x[i : i + 35]) for x in w for i in range(len(x) - 34))
    got = {r["doc_id"]: r for r in substrings.remove_repeats(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), with_text=True).collect()}
    for d, x in enumerate(w):
        gone = {i + j for i in range(len(x) - 34) if often[tuple(x[i : i + 35])] > 1 for j in range(35)}
        assert got[d]["kept_text"] == " ".join(v for i, v in enumerate(x) if i not in gone) and got[d]["n_removed"] == len(gone)


CLASHES = ("score", "lang_pred", "_text", "Size", "copies", "target", "_cell", "_id", "_kept", "_gone", "_rest", "row_a", "taken", "alike", "weird `name", "id", "n", "component_id")


def clashing(spark):
    en, de = "the cat and the dog of the house went to see it", "der Hund und die Katze sind in dem Haus und sehen es"
    texts = [(f"{en} {i} {chr(97 + i % 26) * 3} {i * 7}" if i % 2 else f"{de} {i} {chr(98 + i % 24) * 4} {i * 3}") + "\nshared line here" for i in range(60)]
    rows = [(i, t, ("de", "en")[i % 2], ("a", "b", None)[i % 3], len(t)) for i, t in enumerate(texts)]
    rows += [(100, None, "en", "a", None), (101, "", "en", "a", 0), (102, texts[1], "en", "b", len(texts[1])), (102, texts[1], "en", "b", len(texts[1])), (None, texts[2] + " more", "de", None, 1), (103, "the cat " * 200_000, "en", "a", 1_600_000)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    return d.select("*", *[F.concat(F.lit(f"{c}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))).alias(c) for c in CLASHES])


def test_stages_keep_columns_of_any_name_and_odd_rows(spark):
    import corpus_pipeline as P

    docs = clashing(spark)
    extra = [f"`{c.replace('`', '``')}`" for c in CLASHES]
    for name, stage in P.STAGES[:4]:
        empty = stage(spark, docs.limit(0), "")
        assert empty.columns == docs.columns and empty.count() == 0, name
        out = stage(spark, docs, "")
        assert out.columns == docs.columns and dict(out.dtypes) == dict(docs.dtypes), name
        rows = out.select("doc_id", "text", *extra).collect()
        assert rows and all(r[i] == f"{c}:{'-' if r[0] is None else r[0]}" for r in rows for i, c in enumerate(CLASHES, 2)), name
    assert P.STAGES[4][1](spark, docs.limit(0), "").count() == 0 and P.STAGES[4][1](spark, docs, "").count() >= 66


def test_pipeline_stages_against_plain_versions(spark):
    import corpus_pipeline as P

    docs = clashing(spark)
    told = P.language(spark, docs, "").select("doc_id", "text").collect()
    assert {r["doc_id"] for r in told}.isdisjoint({100, 101}) and len(told) >= 60
    cut = {(r["doc_id"], r["text"]) for r in P.lines(spark, docs, "").select("doc_id", "text").collect()}
    assert len({i for i, _ in cut}) == 63 and all("shared line here" not in t.split("\n") for _, t in cut) and (0, docs.where("doc_id = 0").first()["text"].split("\n")[0]) in cut
    left = Counter(r["doc_id"] for r in P.near_duplicates(spark, docs, "").select("doc_id").collect())
    groups = {r["doc_id"]: r["component_id"] for r in jaccardjoin.near_duplicates(docs).collect()}
    ids = [r["doc_id"] for r in docs.select("doc_id").collect()]
    assert groups[102] == 1 and left == Counter(i for i in ids if i is None or groups[i] == i)
    mixed = Counter((r["doc_id"], r["text"]) for r in P.mixture(spark, docs, "").select("doc_id", "text").collect())
    want = Counter()
    for r in mixing.mix(docs).collect():
        want[r["doc_id"]] += r["copies"]
    sizes = Counter()
    for r in docs.select("source", "text").collect():
        sizes[r["source"]] += len(words(r["text"]))
    assert all(n <= (6 if i == 102 else 3) for (i, _), n in mixed.items()) and {i for i, _ in mixed} <= set(want)
    target, taken = plain_targets(sizes), Counter()
    source = {r["doc_id"]: r["source"] for r in docs.select("doc_id", "source").collect()}
    for (i, t), n in mixed.items():
        taken[source[i]] += n * len(words(t))
    longest = {"a": 400_000, "b": 20, None: 20}
    assert all(abs(taken[s] - target[s]) <= longest[s] for s in sizes)
