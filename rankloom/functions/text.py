"""Sentences, words, label codecs and templates as column expressions: no Python runs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

LETTERS = "[a-zäöüßçéèêíñó]+"
CUT = "[.!?\n]"
#: label numbers of the four-label scheme; START is the pair label before a sequence
B, I, E, S, START = 0, 1, 2, 3, 4
PADS = ("^", "$")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bies(words: Column) -> Column:
    """Label numbers of the letters of a word list."""
    one = lambda w: F.when(F.char_length(w) == 1, F.array(F.lit(S))).otherwise(F.concat(F.array(F.lit(B)), F.array_repeat(F.lit(I), F.greatest(F.char_length(w) - 2, F.lit(0))), F.array(F.lit(E))))
    return F.flatten(F.transform(words, one))


#: Words of a training sequence; longer sentences are cut into several.
PIECE = 12


def long_sentences(docs: DataFrame, min_words: int = 3, min_letters: int = 8) -> DataFrame:
    """doc_id, lang, sent_no, words: every sentence that is long enough, equal ones too."""
    # words come out of the generator: a filter on a column beside it would look for them again
    every = F.transform(F.split(F.lower("text"), CUT, -1), lambda s: F.regexp_extract_all(s, F.lit(LETTERS), F.lit(0)))
    words = docs.select("doc_id", "lang", F.posexplode(every).alias("no", "words")).select("doc_id", "lang", (F.col("no") + 1).alias("sent_no"), "words")
    return words.where((F.size("words") >= min_words) & (F.char_length(F.array_join("words", "")) >= min_letters))


def sentences(docs: DataFrame, min_words: int = 3, min_letters: int = 8, piece: int = PIECE, deal: bool = True) -> DataFrame:
    """seq_id, doc_id, sent_no, part, lang, split, fold, words, tokens, gold: sentences of documents,
    the first of equal ones, in pieces of at most ``piece`` words. Long sentences are cut between
    words, never dropped; null texts give none. Without ``deal`` they stay where they were found."""
    first = long_sentences(docs, min_words, min_letters).groupBy("lang", "words").agg(F.min(F.struct("doc_id", "sent_no")).alias("f"))
    cuts = F.transform(F.sequence(F.lit(0), ((F.size("words") - 1) / piece).cast("int")), lambda i: F.slice("words", i * piece + 1, F.lit(piece)))
    parts = first.select("lang", "f.*", F.posexplode(cuts).alias("part", "words")).withColumn("line", F.array_join("words", ""))
    rest = F.col("doc_id") % 10
    # letters become many rows each further on: sequences are dealt by their name while they are
    # short, into as many parts as the session has, so that what is grouped by sequence stays put
    named = parts.withColumn("seq_id", F.concat_ws(":", "doc_id", "sent_no", "part"))
    dealt = named.repartition(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), "seq_id") if deal else named
    return dealt.select(
        "seq_id", "doc_id", "sent_no", "part", "lang",
        F.when(rest == 0, "test").when(rest == 1, "dev").otherwise("train").alias("split"),
        (F.floor(F.col("doc_id") / 10) % 10).alias("fold"), "words",
        F.split("line", "").alias("tokens"),
        bies(F.col("words")).alias("gold"),
    )


def template_keys(tokens: Column, i: Column) -> Column:
    """The nine keys of position i (from 0): letters at offsets -2..2 and the four adjacent pairs."""
    at = lambda o: F.when(i + o < 0, F.lit(PADS[0])).otherwise(F.coalesce(F.get(tokens, i + o), F.lit(PADS[1])))
    single = [F.concat(F.lit(f"{o}:"), at(o)) for o in range(-2, 3)]
    pairs = [F.concat(F.lit(f"{o}b:"), at(o), at(o + 1)) for o in range(-2, 2)]
    return F.array(*single, *pairs)


def positions(seq: DataFrame, *carry: str) -> DataFrame:
    """seq_id, lang, pos (from 1), token, cur, prev, keys: one row a position."""
    items = F.transform("tokens", lambda t, i: F.struct((i + 1).alias("pos"), t.alias("token"), F.get(F.col("gold"), i).alias("cur"), F.when(i == 0, F.lit(START)).otherwise(F.get(F.col("gold"), i - 1)).alias("prev"), template_keys(F.col("tokens"), i).alias("keys")))
    return seq.select("seq_id", "lang", *carry, F.explode(items).alias("x")).select("seq_id", "lang", *carry, "x.*")


#: The largest toy_number: the longest key has six letters.
MAX_NUMBER = 16 + 6


def numbered(seq: DataFrame) -> DataFrame:
    """seq_id, pos (from 1), n0..n8: toy_number of the position's nine keys, in the keys' order. Plain
    columns: a key's number needs its last letter and its length, and no key is ever built."""
    at = lambda i, o: F.when(i + o < 0, F.lit(PADS[0])).otherwise(F.coalesce(F.get(F.col("tokens"), i + o), F.lit(PADS[1])))
    codes = F.transform(F.sequence(F.lit(0), F.size("tokens") - 1), lambda i: F.struct((i + 1).alias("pos"), *[(F.ascii(at(i, o)) % 17).alias(f"u{o + 2}") for o in range(-2, 3)]))
    rows = seq.select("seq_id", F.explode(codes).alias("x")).select("seq_id", "x.*")
    single = [F.col(f"u{o + 2}") + len(f"{o}:") + 1 for o in range(-2, 3)]
    pairs = [F.col(f"u{o + 3}") + len(f"{o}b:") + 2 for o in range(-2, 2)]
    return rows.select("seq_id", "pos", *[n.alias(f"n{k}") for k, n in enumerate([*single, *pairs])])


def features(seq: DataFrame, *carry: str) -> DataFrame:
    return positions(seq, *carry).select("seq_id", "lang", *carry, "pos", "cur", "prev", F.explode("keys").alias("key"))


def toy_number(key: Column) -> Column:
    """A small number that both engines derive from a key, for weights that need no model."""
    return F.ascii(F.right(key, F.lit(1))) % 17 + F.char_length(key)


def toy_weight(key: Column, cur: Column, prev: Column) -> Column:
    return (toy_number(key) * 7 + cur * 3 + prev) % 11 - 5


def spans(labels: DataFrame, label: str = "cur") -> DataFrame:
    """seq_id, lang, start, end (half-open): words cut where a label opens one (B or S)."""
    w = Window.partitionBy("seq_id").orderBy("pos")
    opens = F.sum(F.when(F.col(label).isin(B, S) | (F.col("pos") == 1), 1).otherwise(0)).over(w)
    return labels.withColumn("word", opens).groupBy("seq_id", "lang", "word").agg(F.min("pos").alias("start"), (F.max("pos") + 1).alias("end")).drop("word")
