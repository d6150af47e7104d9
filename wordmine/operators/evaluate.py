"""Precision, recall and the other measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

BANDS = (10, 100, 1000)


def pr_curve(scores: DataFrame, truth: DataFrame, known: DataFrame | None = None, method: str = "") -> DataFrame:
    """``(method, lang, threshold, retrieved, hit, precision, recall)``: a point for each distinct score.

    ``scores(lang, v, score)``; nulls are not retrieved. Recall divides by all true words, scored or not. Known words
    count as hits if given. Scores are tallied first, so a window sees a row a threshold; thresholds are rounded to six
    places.
    """
    positive = truth.select("lang", "v", F.lit(1).alias("uw"))
    if known is not None:
        positive = positive.union(known.select("lang", F.col("word").alias("v"), F.lit(1).alias("uw"))).distinct()
    joined = scores.where("score is not null").join(positive, ["lang", "v"], "left")
    tally = joined.groupBy("lang", F.round("score", 6).alias("threshold")).agg(F.count("*").alias("n"), F.count("uw").alias("h"))
    upto = Window.partitionBy("lang").orderBy(F.desc("threshold")).rowsBetween(Window.unboundedPreceding, 0)
    total = positive.groupBy("lang").agg(F.count("*").alias("total"))
    curve = tally.withColumns({"retrieved": F.sum("n").over(upto), "hit": F.sum("h").over(upto)}).join(F.broadcast(total), "lang")
    return curve.select(F.lit(method).alias("method"), "lang", "threshold", "retrieved", "hit", F.round(F.col("hit") / F.col("retrieved"), 6).alias("precision"), F.round(F.col("hit") / F.col("total"), 6).alias("recall"))


def pr_summary(curve: DataFrame) -> DataFrame:
    """``(method, lang, points, best_f1, average_precision, recall_max)``."""
    before = Window.partitionBy("method", "lang").orderBy(F.desc("threshold"))
    step = F.col("recall") - F.coalesce(F.lag("recall").over(before), F.lit(0.0))
    f1 = F.when(F.col("hit") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0)
    found = curve.withColumns({"area": step * F.col("precision"), "f1": f1})
    return found.groupBy("method", "lang").agg(F.count("*").alias("points"), F.round(F.max("f1"), 4).alias("best_f1"), F.round(F.sum("area"), 4).alias("average_precision"), F.round(F.max("recall"), 4).alias("recall_max"))


def frequency_histogram(counters: DataFrame, truth: DataFrame) -> DataFrame:
    """``(lang, bin, n)``: true words by order of magnitude of their frequency; bin -1 are those that never occur."""
    joined = truth.join(counters.select("lang", "v", "sf"), ["lang", "v"], "left")
    magnitude = F.when(F.coalesce("sf", F.lit(0)) == 0, -1).otherwise(F.length(F.col("sf").cast("string")) - 1).cast("long")
    return joined.groupBy("lang", magnitude.alias("bin")).agg(F.count("*").alias("n"))


def band_of(sf):
    out = F.lit(len(BANDS))
    for k, edge in reversed(list(enumerate(BANDS))):
        out = F.when(sf < edge, k).otherwise(out)
    return out.cast("long")


def pr_by_band(scores: DataFrame, counters: DataFrame, truth: DataFrame, tau: float, method: str = "") -> DataFrame:
    """``(method, band, strings, true_words, retrieved, hit)`` at one threshold, by frequency of the string."""
    joined = scores.join(counters.select("lang", "v", "sf"), ["lang", "v"]).join(truth.select("lang", "v", F.lit(1).alias("uw")), ["lang", "v"], "left")
    over = F.col("score") >= tau
    return joined.groupBy(F.lit(method).alias("method"), band_of(F.col("sf")).alias("band")).agg(
        F.count("*").alias("strings"), F.count("uw").alias("true_words"), F.sum(over.cast("long")).alias("retrieved"), F.sum((over & F.col("uw").isNotNull()).cast("long")).alias("hit")
    )


def error_examples(first: DataFrame, second: DataFrame, truth: DataFrame, n: int = 10) -> DataFrame:
    """``(lang, rank, v, score, other)``: the best-scored non-words of one method with the other method's score."""
    wrong = first.join(truth.select("lang", "v"), ["lang", "v"], "left_anti").select("lang", "v", F.round("score", 6).alias("score"))
    order = Window.partitionBy("lang").orderBy(F.desc("score"), "v")
    top = wrong.withColumn("rank", F.row_number().over(order).cast("long")).where(F.col("rank") <= n)
    return top.join(second.select("lang", "v", F.round("score", 6).alias("other")), ["lang", "v"], "left").select("lang", "rank", "v", "score", "other")


def error_overlap(first: DataFrame, second: DataFrame, truth: DataFrame, size: int = 200) -> DataFrame:
    """``(lang, first_errors, second_errors, both, jaccard)`` of the non-words among the best ``size`` of two methods."""

    def errors(scores: DataFrame, name: str) -> DataFrame:
        order = Window.partitionBy("lang").orderBy(F.desc(F.round("score", 6)), "v")
        top = scores.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= size)
        return top.join(truth.select("lang", "v"), ["lang", "v"], "left_anti").select("lang", "v", F.lit(1).alias(name))

    both = errors(first, "a").join(errors(second, "b"), ["lang", "v"], "full").groupBy("lang").agg(F.count("a").alias("first_errors"), F.count("b").alias("second_errors"), F.count(F.expr("a + b")).alias("both"), F.count("*").alias("any"))
    return both.select("lang", "first_errors", "second_errors", "both", F.round(F.col("both") / F.col("any"), 6).alias("jaccard"))


def error_typology(examples: DataFrame, known: DataFrame) -> DataFrame:
    """``(lang, kind, n)``: non-words that are compounds of two or three known words, and the rest (fragments)."""
    words = known.select("lang", "word")

    def starts_known(splits: DataFrame) -> DataFrame:
        """Every way to cut a known word off ``rest``, which what is left becomes."""
        ways = splits.select("lang", "v", "rest", F.explode(F.sequence(F.lit(1), F.length("rest"))).alias("at"))
        cut = ways.select("lang", "v", F.expr("substr(rest, 1, at)").alias("word"), F.expr("substr(rest, at + 1)").alias("rest"))
        return cut.join(words, ["lang", "word"], "left_semi").select("lang", "v", "rest")

    one = starts_known(examples.select("lang", "v", F.col("v").alias("rest"))).where("rest <> ''")
    two = starts_known(one)
    three = starts_known(two.where("rest <> ''"))
    compounds = two.union(three).where("rest = ''").select("lang", "v").distinct().withColumn("is", F.lit(True))
    kind = F.when(F.col("is"), "compound").otherwise("fragment")
    return examples.select("lang", "v").distinct().join(compounds, ["lang", "v"], "left").groupBy("lang", kind.alias("kind")).agg(F.count("*").alias("n"))


def frame_profile(frames: DataFrame) -> DataFrame:
    """``(lang, frames, with_longer_word, edges, top_member)``: frames with a word of two letters or more, members that are an edge, the member seen most."""
    members = frames.select("lang", "frame_id", F.explode(F.array("w_l", "w_r")).alias("w"))
    shape = members.groupBy("lang").agg(F.count_distinct("frame_id").alias("frames"), F.count_distinct(F.when(F.length("w") > 1, F.col("frame_id"))).alias("with_longer_word"), F.sum((F.col("w") == "#").cast("long")).alias("edges"))
    times = members.groupBy("lang", "w").agg(F.count("*").alias("n"))
    top = times.groupBy("lang").agg(F.max(F.struct("n", "w")).alias("m")).select("lang", F.col("m.w").alias("top_member"))
    return shape.join(top, "lang")


def frame_coverage(pairs: DataFrame, frames: DataFrame, matched) -> DataFrame:
    """``(lang, frame_id, length, matched)``: seed words of each length that each frame matches."""
    ids = frames.select("lang", F.col("w_l").alias("wl"), F.col("w_r").alias("wr"), "frame_id")
    length = F.least(F.length("v"), F.lit(5)).cast("long")
    return pairs.where(matched).join(F.broadcast(ids), ["lang", "wl", "wr"]).groupBy("lang", "frame_id", length.alias("length")).agg(F.count("*").alias("matched"))


def state_cost(found: DataFrame, m: int = 50) -> DataFrame:
    """``(lang, strings, neighbor_entries, neighbor_bytes, frame_bytes)``: what each variety keeps: an entry (16 bytes) a distinct neighbour and side, against ``m`` counts of 8 bytes."""
    sides = found.select("lang", "v", F.explode(F.array(F.concat(F.lit("l"), F.coalesce("lch", F.lit("#"))), F.concat(F.lit("r"), F.coalesce("rch", F.lit("#"))))).alias("x"))
    each = sides.groupBy("lang", "v", "x").agg(F.count("*").alias("n")).groupBy("lang", "v").agg(F.count("*").alias("entries"))
    total = each.groupBy("lang").agg(F.count("*").alias("strings"), F.sum("entries").alias("neighbor_entries"))
    return total.select("lang", "strings", "neighbor_entries", (F.col("neighbor_entries") * 16).alias("neighbor_bytes"), (F.col("strings") * 8 * m).alias("frame_bytes"))


def segment_prf(gold: DataFrame, found: DataFrame) -> DataFrame:
    """``(lang, gold_words, found_words, right, precision, recall, f1)`` of words by place. Both ``(lang, id, start, stop)``."""
    right = gold.join(found, ["lang", "id", "start", "stop"], "left_semi").groupBy("lang").agg(F.count("*").alias("right"))
    g, f = gold.groupBy("lang").agg(F.count("*").alias("gold_words")), found.groupBy("lang").agg(F.count("*").alias("found_words"))
    both = g.join(f, "lang", "left").join(right, "lang", "left").select("lang", "gold_words", F.coalesce("found_words", F.lit(0)).alias("found_words"), F.coalesce("right", F.lit(0)).alias("right"))
    return both.withColumns({"precision": F.round(F.col("right") / F.col("found_words"), 6), "recall": F.round(F.col("right") / F.col("gold_words"), 6), "f1": F.round(2 * F.col("right") / (F.col("found_words") + F.col("gold_words")), 6)})
