"""Scores of wordhood: word ratio, tolerant word ratio, neighbour variety, frame variety, and their blends."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from wordmine.functions.runtime import BROADCAST_ROWS, cut, small
from wordmine.operators import occurrences

#: Fixed values of the experiments: weights of a blend, frames, tolerated cost, smallest frequency by corpus size.
MORPH_WEIGHT, DIST_WEIGHT, FRAMES, COST = 50.0, 0.8, 50, 2
MIN_FREQUENCY = {"SMALL": 0, "MIDDLE": 15, "LARGE": 1500}
#: The same for tiers that are ten times, not a hundred times, as large as the next smaller one.
TIER_FREQUENCY = {"SMALL": 0, "MIDDLE": 2, "LARGE": 15}
#: Share of a string's occurrences that a frame has to surround; not published, small enough for 50 frames to match.
FRAME_SHARE = "0.005"
#: Strings up to which each has a table of buckets of its pairs in every task.
BUCKET_STRINGS = 10_000
#: Strings of which 64 bits each may be broadcast.
HASHED_STRINGS = 20_000_000
#: Buckets of pairs of words, the heaviest of a language, that frames are looked for in first.
HEAVIEST = 100


def word_ratio(counters: DataFrame, min_sf: int = 0) -> DataFrame:
    """Share of occurrences cut as a word; strings under ``min_sf`` are discarded."""
    return counters.where(F.col("sf") >= max(1, min_sf)).select("lang", "v", "sf", "wf", (F.col("wf") / F.col("sf")).alias("ratio"))


def tolerant_word_ratio(counters: DataFrame, th: int = COST, min_sf: int = 0) -> DataFrame:
    """The same with near-miss words counted."""
    gwf = F.col(f"gwf_{th}")
    return counters.where(F.col("sf") >= max(1, min_sf)).select("lang", "v", "sf", gwf.alias("gwf"), (gwf / F.col("sf")).alias("ratio"))


def tolerant_sweep(counters: DataFrame, thresholds: tuple[int, ...]) -> DataFrame:
    """Ratios of all thresholds counted, a row each."""
    rows = F.explode(F.array(*[F.struct(F.lit(th).cast("long").alias("th"), F.col(f"gwf_{th}").alias("gwf")) for th in thresholds]))
    return counters.select("lang", "v", "sf", rows.alias("r")).select("lang", "v", "sf", "r.th", "r.gwf", (F.col("r.gwf") / F.col("sf")).alias("ratio"))


def neighbor_variety(counters: DataFrame, distinct_edge: bool = False) -> DataFrame:
    """The smaller number of neighbours on a side: distinct letters plus edges, each edge once a time or just once."""
    edge = lambda c: F.least(F.col(c), F.lit(1)) if distinct_edge else F.col(c)
    left, right = F.col("l_chars") + edge("l_edge"), F.col("r_chars") + edge("r_edge")
    return counters.select("lang", "v", left.cast("long").alias("l_variety"), right.cast("long").alias("r_variety"), F.least(left, right).cast("long").alias("variety"))


def _share(th: str) -> Fraction:
    return Fraction(th)


def matches_frame(th: str = FRAME_SHARE, strict: bool = False):
    """Whether t / f reaches th, in whole numbers."""
    q = _share(th)
    left, right = F.col("t") * q.denominator, F.col("f") * q.numerator
    return left > right if strict else left >= right


def _strings(strings: DataFrame, broadcast: bool | None) -> DataFrame:
    """Strings to join with; broadcast if they are known to be few, or, where that isn't known, counted first."""
    wanted = strings.select("lang", "v")
    return small(wanted) if broadcast is None else F.broadcast(wanted) if broadcast else wanted


def _hits(runs: DataFrame, strings: DataFrame, broadcast: bool | None) -> DataFrame:
    """``runs`` that are one of ``strings``, with how often (``t``); ``occurrences.run_counts`` has looked for them already."""
    return runs if "t" in runs.columns else runs.join(_strings(strings, broadcast), ["lang", "v"]).withColumn("t", F.lit(1).cast("long"))


def pair_counts(runs: DataFrame, strings: DataFrame, sides: str = "both", broadcast: bool | None = None) -> DataFrame:
    """``(lang, v, wl, wr, t, f)``: how often each pair of words surrounds each string, and the string's count of aligned places.

    ``f`` is the sum over a string's pairs. ``broadcast``: whether the strings are known to be few; they are counted if not said.
    """
    keys = {"both": ["wl", "wr"], "left": ["wl"], "right": ["wr"]}[sides]
    # counted and summed where all of a string's pairs are, after one shuffle
    hit = _hits(runs, strings, broadcast).select("lang", "v", *keys, "t").repartition("lang", "v")
    counts = hit.groupBy("lang", "v", *keys).agg(F.sum("t").alias("t"))
    return counts.withColumn("f", F.sum("t").over(Window.partitionBy("lang", "v")))


def heavy_pairs(texts: DataFrame, strings: DataFrame, th: str = FRAME_SHARE, part_rows: int = occurrences.TALLY_ROWS, bucket_strings: int = BUCKET_STRINGS) -> DataFrame:
    """``pair_counts`` of the words ``texts(lang, words)``, but only pairs that reach ``th`` of their string's places; exact.

    Up to ``bucket_strings`` strings, one scan counts each string's places and pairs in buckets, and a second one the pairs
    of buckets that reach the share, whatever the size of the corpus. For more strings, each part of the texts names the pairs that reach it there, which none of these misses; those that still can reach it
    are then counted everywhere, unless each part has named them or could not hold them unnamed. So few pairs leave the
    scans, of which a large corpus has nearly one a word. The strings are broadcast: for numbers of them that have been checked.
    """
    share = _share(th)
    if strings.limit(bucket_strings + 1).count() <= bucket_strings:
        found = occurrences.bucket_counts(texts, cut(occurrences.heavy_buckets(texts, strings, share)))
        return found.groupBy("lang", "v", "wl", "wr", "f").agg(F.sum("t").alias("t")).select("lang", "v", "wl", "wr", "t", "f").where(matches_frame(th))
    parts = cut(occurrences.nominated(texts, strings, share, part_rows=part_rows))
    whole = parts.where("f is not null").groupBy("lang", "v").agg(F.sum("f").alias("f"), F.sum("slack").alias("slack"))
    named = parts.where("f is null").groupBy("lang", "v", "wl", "wr").agg(F.sum("t").alias("t"), F.sum("slack").alias("own"))
    rest = F.col("slack") - F.col("own")
    open_ = cut(named.join(F.broadcast(whole), ["lang", "v"]).where((F.col("t") + rest) * share.denominator >= F.col("f") * share.numerator))
    unsure = open_.where(rest > 0).select("lang", "v", "wl", "wr", "f")
    if unsure.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS:
        counted = occurrences.run_counts(texts, unsure)
    else:
        counted = occurrences.triple_counts(texts, unsure)
    sums = unsure.join(counted.groupBy("lang", "v", "wl", "wr").agg(F.sum("t").alias("t")), ["lang", "v", "wl", "wr"])
    columns = ["lang", "v", "wl", "wr", "t", "f"]
    return open_.where(rest == 0).select(columns).union(sums.select(columns)).where(matches_frame(th))


def distinct_pairs(sets: DataFrame) -> DataFrame:
    """``(lang, v, n)``: how many pairs of words surround each string, from ``occurrences.neighbor_sets``."""
    after = F.size(F.array_distinct(F.split(F.array_join(F.collect_list("wrs"), " "), " "))).cast("long")
    return sets.groupBy("lang", "v", "wl").agg(after.alias("n")).groupBy("lang", "v").agg(F.sum("n").alias("n"))


def induce_frames(pairs: DataFrame, m: int = FRAMES, th: str = FRAME_SHARE, strict: bool = False) -> DataFrame:
    """``(lang, frame_id, w_l, w_r, n_matched)``: the ``m`` pairs of a language that match most seed words.

    Ties by the sum of shares (in millionths), then of counts, then by the words. A seed matches at most 1/th pairs, so
    few rows pass the filter.
    """
    return _frames(_best(_tally(pairs, th, strict), m))


def _tally(pairs: DataFrame, th: str, strict: bool = False) -> DataFrame:
    """``(lang, wl, wr, n_matched, shares, ts)``: what frames are ranked by."""
    share = F.expr("(t * 1000000) div f")
    return pairs.where(matches_frame(th, strict)).groupBy("lang", "wl", "wr").agg(F.count("*").alias("n_matched"), F.sum(share).alias("shares"), F.sum("t").alias("ts"))


def _best(tally: DataFrame, m: int) -> DataFrame:
    order = Window.partitionBy("lang").orderBy(F.desc("n_matched"), F.desc("shares"), F.desc("ts"), "wl", "wr")
    return tally.withColumn("frame_id", F.row_number().over(order).cast("long")).where(F.col("frame_id") <= m)


def _frames(ranked: DataFrame) -> DataFrame:
    return ranked.select("lang", "frame_id", F.col("wl").alias("w_l"), F.col("wr").alias("w_r"), "n_matched")


def best_frames(texts: DataFrame, strings: DataFrame, m: int = FRAMES, th: str = FRAME_SHARE, heaviest: int = HEAVIEST, bits: int = occurrences.PAIR_BITS) -> DataFrame:
    """``induce_frames`` of all pairs around ``strings(lang, v)`` in ``texts(lang, words)``, for many strings; exact.

    Nearly all pairs around a rare string have the share there, but only ``m`` are asked for. So one scan counts each string's
    places, a second one bounds from above, in buckets of pairs, how many strings a pair can match, and a third one counts the
    pairs of the ``heaviest`` buckets. The last of the ``m`` best of these says which other buckets can hold a better or
    an equal one; their pairs are counted too. Strings are told apart by 64 bits, which are broadcast: for numbers of them that
    have been checked.
    """
    places = occurrences.Places(cut(occurrences.place_counts(texts, occurrences.hashed(strings))))
    sums = cut(occurrences.pair_buckets(texts, places, _share(th), bits=bits))

    def tally(buckets: DataFrame) -> DataFrame:
        found = occurrences.triples_of_buckets(texts, places, buckets, bits=bits)
        return _tally(found.groupBy("lang", "h", "wl", "wr", "f").agg(F.sum("t").alias("t")), th)

    order = Window.partitionBy("lang").orderBy(F.desc("weight"), "bucket")
    ranked = cut(sums.withColumn("rank", F.row_number().over(order)))
    best = cut(_best(tally(ranked.where(F.col("rank") <= heaviest)), m))
    least = best.where(F.col("frame_id") == m).select("lang", F.col("n_matched").alias("least"))
    rest = ranked.where(F.col("rank") > heaviest).join(F.broadcast(least), "lang", "left").where(F.col("weight") >= F.coalesce("least", F.lit(0)) * occurrences.MATCHED)
    if not rest.isEmpty():
        best = _best(best.drop("frame_id").unionByName(tally(rest)), m)
    return _frames(best)


def frame_counts(runs: DataFrame, strings: DataFrame, frames: DataFrame, m: int = FRAMES, broadcast: bool | None = None) -> DataFrame:
    """``(lang, v, f, t)``: one aggregation, ``t`` a vector of ``m`` counts; frames are broadcast, strings if they are few.

    ``f`` counts all aligned places, in a frame or not.
    """
    hit = _hits(runs, strings, broadcast)
    ids = frames.select("lang", F.col("w_l").alias("wl"), F.col("w_r").alias("wr"), "frame_id")
    placed = hit.join(F.broadcast(ids), ["lang", "wl", "wr"], "left")
    sums = [F.sum(F.when(F.col("frame_id") == k, F.col("t")).otherwise(0)).alias(f"t{k}") for k in range(1, m + 1)]
    wide = placed.groupBy("lang", "v").agg(F.sum("t").alias("f"), *sums)
    return wide.select("lang", "v", "f", F.array(*[f"t{k}" for k in range(1, m + 1)]).alias("t"))


def frame_rows(runs: DataFrame, strings: DataFrame, frames: DataFrame, broadcast: bool | None = None) -> DataFrame:
    """``(lang, v, frame_id, t, f)`` in long form, for many frames."""
    hit = _hits(runs, strings, broadcast)
    ids = frames.select("lang", F.col("w_l").alias("wl"), F.col("w_r").alias("wr"), "frame_id")
    counts = hit.join(F.broadcast(ids), ["lang", "wl", "wr"], "left").groupBy("lang", "v", "frame_id").agg(F.sum("t").alias("t"))
    return counts.withColumn("f", F.sum("t").over(Window.partitionBy("lang", "v"))).where("frame_id is not null")


def frame_variety(counts: DataFrame, strings: DataFrame, th: str = FRAME_SHARE, strict: bool = False) -> DataFrame:
    """``(lang, v, f, variety)``: how many frames match each string; 0 where it never stands between word boundaries."""
    q = _share(th)
    hit = lambda t: (t * q.denominator > F.col("f") * q.numerator) if strict else (t * q.denominator >= F.col("f") * q.numerator)
    found = counts.select("lang", "v", "f", F.size(F.filter("t", hit)).cast("long").alias("variety"))
    return strings.select("lang", "v").join(found, ["lang", "v"], "left").select("lang", "v", F.coalesce("f", F.lit(0)).alias("f"), F.coalesce("variety", F.lit(0)).alias("variety"))


def frame_variety_rows(found: DataFrame, strings: DataFrame, th: str = FRAME_SHARE, strict: bool = False) -> DataFrame:
    """The same from counts in long form (``frame_rows``), for more frames than a vector holds."""
    matched = found.where(matches_frame(th, strict)).groupBy("lang", "v").agg(F.count("*").alias("variety"))
    return strings.select("lang", "v").join(matched, ["lang", "v"], "left").select("lang", "v", F.coalesce("variety", F.lit(0)).alias("variety"))


def raw_variety(counts: DataFrame, strings: DataFrame, least: int = 1) -> DataFrame:
    """Ablation: frames that surround a string at least so often, not divided by its frequency."""
    found = counts.select("lang", "v", F.size(F.filter("t", lambda t: t >= least)).cast("long").alias("variety"))
    return strings.select("lang", "v").join(found, ["lang", "v"], "left").select("lang", "v", F.coalesce("variety", F.lit(0)).alias("variety"))


def blend(morph: DataFrame, dist: DataFrame, w_morph: float = MORPH_WEIGHT, w_dist: float = DIST_WEIGHT) -> DataFrame:
    """``(lang, v, morph, dist, score)``: the weighted sum of a ratio and frame variety; a missing part counts 0.

    Neighbour variety has no score for the strings that its filter drops, so it can't be blended.
    """
    if "l_variety" in dist.columns:
        raise ValueError("neighbour variety can't be blended: it leaves strings without a score")
    both = morph.select("lang", "v", "ratio").join(dist.select("lang", "v", "variety"), ["lang", "v"], "full")
    m, d = F.coalesce("ratio", F.lit(0.0)), F.coalesce("variety", F.lit(0)).cast("long")
    return both.select("lang", "v", m.alias("morph"), d.alias("dist"), (F.lit(w_morph) * m + F.lit(w_dist) * d).alias("score"))


def blend_sweep(morph: DataFrame, dist: DataFrame, grid: list[tuple[float, float]]) -> DataFrame:
    """Blends of all weight pairs, a row each."""
    base = blend(morph, dist)
    weights = F.explode(F.array(*[F.struct(F.lit(a).alias("w_morph"), F.lit(b).alias("w_dist")) for a, b in grid]))
    return base.select("lang", "v", "morph", "dist", weights.alias("w")).select("lang", "v", "w.w_morph", "w.w_dist", (F.col("w.w_morph") * F.col("morph") + F.col("w.w_dist") * F.col("dist")).alias("score"))
