"""Known words, the words held out of the dictionary, candidates and the truth."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from wordmine.functions.runtime import small

LENGTHS = (2, 3, 4)
FREQUENT = 100
HELD_DIGITS = ("0", "1", "2", "3")


def vocabulary(clauses: DataFrame) -> DataFrame:
    """``(lang, word, n)`` by the blanks."""
    return clauses.select("lang", F.explode(F.split("gold", " ")).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))


def holdout(words: DataFrame) -> DataFrame:
    """Short words, not among the most frequent of their language, that a hash picks: real words unknown to the dictionary."""
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "word")
    top = words.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= FREQUENT).select("lang", "word")
    picked = words.where(F.length("word").between(min(LENGTHS), max(LENGTHS)) & F.substring(F.md5("word"), 1, 1).isin(*HELD_DIGITS))
    return picked.join(F.broadcast(top), ["lang", "word"], "left_anti")


def known_words(words: DataFrame, held: DataFrame) -> DataFrame:
    return words.join(small(held.select("lang", "word")), ["lang", "word"], "left_anti").select("lang", "word")


def strings(clauses: DataFrame, lengths: tuple[int, ...] = LENGTHS, limit: int = 512) -> DataFrame:
    """``(lang, v)``: every run of letters of the lengths asked for, a row for each place where it stands.

    Clauses are cut every ``limit`` letters, each part with the letters that its last runs reach into, and letters are
    split below a generator: so a long clause is split once, not once a place.
    """
    reach = limit + max(lengths) - 1
    parts = clauses.select("lang", "chars", F.explode(F.expr(f"sequence(0, greatest(length(chars) - 1, 0) div {limit})")).alias("part"))
    letters = parts.select("lang", F.split(F.substr("chars", F.col("part") * limit + 1, F.lit(reach)), "").alias("letters"))

    def runs(k: int) -> Column:
        last = F.least(F.lit(limit), F.size("letters") - k + 1)
        return F.when(last > 0, F.transform(F.sequence(F.lit(1), last), lambda i: F.array_join(F.slice("letters", i, k), ""))).otherwise(F.array().cast("array<string>"))

    return letters.where("letters[0] <> ''").select("lang", F.explode(F.concat(*[runs(k) for k in lengths])).alias("v"))


def substrings(sentences: DataFrame, lengths: tuple[int, ...] = LENGTHS) -> DataFrame:
    """All distinct substrings of the lengths asked for."""
    return strings(sentences, lengths).distinct().withColumn("k", F.length("v").cast("long"))


def candidates(sentences: DataFrame, known: DataFrame, lengths: tuple[int, ...] = LENGTHS) -> DataFrame:
    """``(lang, v, k)``: the strings in question, without the dictionary's words."""
    short = known.where(F.length("word").isin(*lengths)).select("lang", F.col("word").alias("v"))
    return substrings(sentences, lengths).join(short, ["lang", "v"], "left_anti").select("lang", "v", "k")


def truth(strings: DataFrame, held: DataFrame) -> DataFrame:
    """Candidates that are held-out words."""
    return strings.join(held.select("lang", F.col("word").alias("v")), ["lang", "v"], "left_semi").select("lang", "v")


def typed_words(conversations: DataFrame, times: int = 2) -> DataFrame:
    """Words that users typed at least so often: the log that guides annotation."""
    words = F.split(F.trim(F.regexp_replace(F.lower("text"), r"[^\p{L}]+", " ")), " ")
    typed = conversations.where("role = 'user'").select(F.explode(words).alias("v")).where("v <> ''")
    return typed.groupBy("v").agg(F.count("*").alias("n")).where(F.col("n") >= times).select("v")


def adhesive(words: DataFrame, top: int = 10) -> DataFrame:
    """``(lang, ch, side)``: letters that often stand as words and often begin (head) or end (tail) words. Our reconstruction."""
    single = words.where(F.length("word") == 1).select("lang", F.col("word").alias("ch"), F.col("n").alias("alone"))
    longer = words.where(F.length("word") > 1)
    sides = [longer.groupBy("lang", F.substring("word", start, 1).alias("ch")).agg(F.sum("n").alias("inside")).withColumn("side", F.lit(side)) for side, start in (("head", 1), ("tail", -1))]
    both = sides[0].union(sides[1]).join(single, ["lang", "ch"])
    order = Window.partitionBy("lang", "side").orderBy(F.desc(F.least("alone", "inside")), "ch")
    return both.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top).select("lang", "ch", "side")


def adhesive_filter(scored: DataFrame, letters: DataFrame, known: DataFrame) -> DataFrame:
    """Drops strings made of an adhesive letter and known words: head + word, word + tail, head + (word or nothing) + tail."""
    heads = letters.where("side = 'head'").select("lang", F.col("ch").alias("first"), F.lit(True).alias("is_head"))
    tails = letters.where("side = 'tail'").select("lang", F.col("ch").alias("last"), F.lit(True).alias("is_tail"))
    short = known.where(F.length("word") <= max(LENGTHS) - 1)
    parts = scored.withColumns({"first": F.substring("v", 1, 1), "last": F.substring("v", -1, 1), "tail_part": F.expr("substr(v, 2)"), "head_part": F.expr("substr(v, 1, length(v) - 1)"), "middle": F.expr("substr(v, 2, length(v) - 2)")})
    found = parts.join(F.broadcast(heads), ["lang", "first"], "left").join(F.broadcast(tails), ["lang", "last"], "left")
    for part in ("tail_part", "head_part", "middle"):
        found = found.join(short.select("lang", F.col("word").alias(part), F.lit(True).alias(f"known_{part}")), ["lang", part], "left")
    yes = lambda c: F.coalesce(F.col(c), F.lit(False))
    drop = (yes("is_head") & yes("known_tail_part")) | (yes("is_tail") & yes("known_head_part")) | (yes("is_head") & yes("is_tail") & (yes("known_middle") | (F.col("middle") == "")))
    return found.where(~drop).select(*scored.columns)
