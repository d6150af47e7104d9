"""Queries of the word-discovery methods and their DuckDB twins, by name."""

from __future__ import annotations

from collections.abc import Callable
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wordmine import surface
from wordmine.functions.runtime import BROADCAST_ROWS, cut, small, written
from wordmine.operators import evaluate, evidence, lexicon, occurrences, tagger
from wordmine.plans.choose import Choice, choose, open_vocabulary
from wordmine.sources import corpus
from wordmine.twins import HASH, gold, pr, twin

FLAGSHIP = "word_ratio_gold"
TIERS = ("SMALL", "MIDDLE", "LARGE")
COSTS = (0, 50, 100, 200, 400)
TOLERATED = evidence.COST * tagger.SCALE
STRICT_SHARE = "0.02"


class Setup:
    """The inputs that the methods share, each built when first asked for. Small sets are cut so that they are built once."""

    def __init__(self, spark: SparkSession, sf_dir: str, docs: DataFrame | None = None):
        self.spark, self.sf = spark, sf_dir
        self.docs = self.table("documents") if docs is None else docs

    def table(self, name: str) -> DataFrame:
        return corpus.table(self.spark, self.sf, name)

    @cached_property
    def clauses(self) -> DataFrame:
        return corpus.clauses(self.docs)

    @cached_property
    def stored(self) -> DataFrame:
        """The clauses, cut and written once: vocabulary, test sentences, trainer and decoder scan these."""
        return corpus.stored(self.clauses)

    @cached_property
    def words(self) -> DataFrame:
        return cut(lexicon.vocabulary(self.stored))

    @cached_property
    def held(self) -> DataFrame:
        return cut(lexicon.holdout(self.words))

    @cached_property
    def known(self) -> DataFrame:
        return lexicon.known_words(self.words, self.held)

    @cached_property
    def tests(self) -> DataFrame:
        return cut(corpus.test_sentences(self.stored))

    @cached_property
    def candidates(self) -> DataFrame:
        return cut(lexicon.candidates(self.tests, self.known))

    @cached_property
    def truth(self) -> DataFrame:
        return lexicon.truth(self.candidates, self.held)

    @cached_property
    def few_candidates(self) -> bool:
        """Whether candidates may be broadcast; the planner, which looks at the alphabet too, says the same."""
        return self.candidates.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS

    @cached_property
    def plan(self) -> Choice:
        return choose(self.words.select(F.col("word").alias("chars")), self.candidates)

    @cached_property
    def occurrences(self) -> DataFrame:
        return occurrences.occurrences(occurrences.gold_confidence(self.stored), self.candidates, broadcast=self.few_candidates)

    @cached_property
    def counters(self) -> DataFrame:
        """Counters by the blanks: hits are looked up in the scan, or joined where candidates or the alphabet are too many for its tables."""
        codes = self.plan.codes
        if codes and self.candidates.count() * (codes[1] - codes[0] + 32) <= tagger.GOLD_CELLS:
            return cut(tagger.counted_gold(self.stored, self.candidates, codes))
        return cut(occurrences.count_all(self.occurrences, code_range=self.plan.codes))

    @cached_property
    def seeds(self) -> DataFrame:
        words = self.tests.select("lang", F.explode(F.split("gold", " ")).alias("word")).distinct()
        return cut(self.known.join(small(cut(words)), ["lang", "word"], "left_semi").select("lang", F.col("word").alias("v")))

    @cached_property
    def tagger_texts(self) -> DataFrame:
        """Words of the tagger, decoded once and written: frames and their counts read little more than the letters."""
        return written(tagger.segmented(self.pieces, self.weights), "words", "zstd")

    @cached_property
    def gold_texts(self) -> DataFrame:
        """Words by the blanks, as the clauses have them already."""
        return self.stored.select("lang", F.col("gold").alias("words"))

    def counted_runs(self, texts: DataFrame, strings: DataFrame, lengths: tuple[int, ...] | None = lexicon.LENGTHS) -> DataFrame:
        """Words and runs of words that are one of ``strings``, with the words beside them; counted in the scan if the strings are few."""
        if strings.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
            return occurrences.run_counts(texts, strings)
        return occurrences.word_runs(texts.select("lang", F.split("words", " ").alias("ws")), lengths)

    def framed_runs(self, texts: DataFrame, pairs: DataFrame) -> DataFrame:
        """The same for the candidates, where only ``pairs(lang, wl, wr)``, or one of the two words, need be told apart."""
        if self.few_candidates:
            return occurrences.run_counts(texts, self.candidates, pairs=pairs)
        return self.counted_runs(texts, self.candidates)

    def heavy_pairs(self, texts: DataFrame, strings: DataFrame, th: str = evidence.FRAME_SHARE) -> DataFrame:
        """Pairs of words that reach ``th`` of a string's places: all that frames are induced from."""
        if strings.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
            return evidence.heavy_pairs(texts, strings, th)
        return evidence.pair_counts(self.counted_runs(texts, strings, None), strings).where(evidence.matches_frame(th))

    def frames_of_many(self, strings: DataFrame, th: str) -> DataFrame:
        """Frames induced from many strings, of which most are rare."""
        if strings.limit(evidence.HASHED_STRINGS + 1).count() <= evidence.HASHED_STRINGS:
            return evidence.best_frames(self.tagger_texts, strings, th=th)
        return evidence.induce_frames(self.heavy_pairs(self.tagger_texts, strings, th), th=th)

    @cached_property
    def seed_pairs(self) -> DataFrame:
        return cut(self.heavy_pairs(self.tagger_texts, self.seeds))

    @cached_property
    def frames(self) -> DataFrame:
        return cut(evidence.induce_frames(self.seed_pairs))

    @cached_property
    def gold_frames(self) -> DataFrame:
        return cut(evidence.induce_frames(self.heavy_pairs(self.gold_texts, self.seeds)))

    @cached_property
    def sample_frames(self) -> DataFrame:
        """Frames induced on one document in ten."""
        part = self.tier("MIDDLE")
        part.weights, part.seeds = self.weights, self.seeds
        return part.frames

    @cached_property
    def runs(self) -> DataFrame:
        """Candidates among the words and runs of words of the tagger, with the words beside them."""
        return self.counted_runs(self.tagger_texts, self.candidates)

    @cached_property
    def vectors(self) -> DataFrame:
        return cut(evidence.frame_counts(self.framed_runs(self.tagger_texts, _pairs(self.frames)), self.candidates, self.frames, broadcast=self.few_candidates))

    @cached_property
    def gold_vectors(self) -> DataFrame:
        return cut(evidence.frame_counts(self.framed_runs(self.gold_texts, _pairs(self.gold_frames)), self.candidates, self.gold_frames, broadcast=self.few_candidates))

    @cached_property
    def m0(self) -> DataFrame:
        return evidence.word_ratio(self.t_counters)

    @cached_property
    def m1(self) -> DataFrame:
        return evidence.tolerant_word_ratio(self.t_counters, TOLERATED)

    @cached_property
    def gold_m0(self) -> DataFrame:
        return evidence.word_ratio(self.counters)

    @cached_property
    def d0(self) -> DataFrame:
        return evidence.neighbor_variety(self.counters)

    @cached_property
    def d1(self) -> DataFrame:
        return evidence.frame_variety(self.vectors, self.candidates)

    @cached_property
    def gold_d1(self) -> DataFrame:
        return evidence.frame_variety(self.gold_vectors, self.candidates)

    @cached_property
    def pieces(self) -> DataFrame:
        return corpus.pieces(self.stored)

    @cached_property
    def training(self) -> DataFrame:
        return corpus.pieces(tagger.training_clauses(self.stored, self.held, self.tests))

    @cached_property
    def weights(self) -> DataFrame:
        return cut(tagger.count_weights(cut(tagger.training_features(self.stored, self.held, self.tests))))

    @cached_property
    def decoded(self) -> DataFrame:
        return tagger.boundary_confidence(self.pieces, self.weights)

    @cached_property
    def t_counters(self) -> DataFrame:
        """Counters by the tagger: hits are looked up in the decoder, or joined where candidates are too many to broadcast."""
        if self.few_candidates:
            return cut(tagger.counted(self.pieces, self.weights, self.candidates, COSTS))
        return cut(occurrences.count_all(occurrences.occurrences(self.decoded.select("lang", "chars", "conf"), self.candidates, broadcast=False), COSTS, code_range=self.plan.codes))

    def both(self) -> Setup:
        """Takes words and counters of the tagger from one decoding, for queries that need both."""
        if self.few_candidates and not {"tagger_texts", "t_counters"} & vars(self).keys():
            found = written(tagger.counted_texts(self.pieces, self.weights, self.candidates, COSTS), "words")
            self.tagger_texts, self.t_counters = tagger.texts_of(found), cut(tagger.counters_of(found))
        return self

    @cached_property
    def clean_training(self) -> DataFrame:
        """Pieces of documents labelled good and not toxic, for the perceptron."""
        clean = self.table("labels").where("quality = 1 and toxic = 0").select("doc_id")
        return self.training.join(clean, "doc_id", "left_semi")

    @cached_property
    def perceptron(self) -> DataFrame:
        """Averaged perceptron of a smaller bound than the operator's own: 60,000 letters a language, three epochs."""
        return cut(tagger.train_tagger(self.clean_training, epochs=3, letters=60_000))

    @cached_property
    def p_counters(self) -> DataFrame:
        return tagger.counted(self.pieces, self.perceptron, self.candidates, COSTS)

    def tier(self, name: str) -> Setup:
        return Setup(self.spark, self.sf, corpus.tier(self.table("documents"), name))


def _pairs(frames: DataFrame) -> DataFrame:
    return frames.select("lang", F.col("w_l").alias("wl"), F.col("w_r").alias("wr"))


def _score(frame: DataFrame, column: str) -> DataFrame:
    return frame.select("lang", "v", F.col(column).cast("double").alias("score"))


QUERIES: dict[str, tuple[Callable[[Setup], DataFrame], str | None]] = {}


def query(name: str, sql: str | None = None):
    def put(build: Callable[[Setup], DataFrame]) -> Callable:
        QUERIES[name] = (build, sql)
        return build

    return put


# corpus and lexicon

query(
    "page_text",
    r"""
SELECT page_id, length(t) AS n_chars, md5(t) AS text_md5 FROM (SELECT page_id, trim(regexp_replace(
  replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<(script|style)\b.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'),
  '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', chr(39)), '&amp;', '&'), '\s+', ' ', 'g')) AS t FROM pages)""",
)(lambda s: s.table("pages").withColumn("t", corpus.strip_page(F.col("html"))).select("page_id", F.length("t").cast("long").alias("n_chars"), F.md5("t").alias("text_md5")))
query("clauses", twin("SELECT doc_id, sent_no, lang, source, md5(gold) AS gold_md5, n FROM clauses"))(lambda s: s.clauses.select("doc_id", "sent_no", "lang", "source", F.md5("gold").alias("gold_md5"), "n"))
query("char_volume", twin("SELECT lang, count(*) AS n_clauses, sum(n)::BIGINT AS letters, max(n) AS longest FROM clauses GROUP BY lang"))(
    lambda s: s.clauses.groupBy("lang").agg(F.count("*").alias("n_clauses"), F.sum("n").alias("letters"), F.max("n").alias("longest"))
)
_TIER = HASH
query("tier_sample", f"SELECT t AS tier, count(*) FILTER (WHERE {_TIER} % m = 0) AS docs, count(*) FILTER (WHERE {_TIER} % m = 0 AND {_TIER} % p <> 0) AS outside_next FROM documents, (VALUES ('SMALL', 100, 10), ('MIDDLE', 10, 1), ('LARGE', 1, 1)) v(t, m, p) GROUP BY t")(
    lambda s: _tiers(s)
)
query("exact_dedup", "SELECT min(doc_id) AS doc_id FROM documents GROUP BY text")(lambda s: corpus.exact_dedup(s.docs).select("doc_id"))
query("test_sentences", twin("SELECT doc_id, sent_no, lang, source, chars FROM tests"))(lambda s: s.tests.select("doc_id", "sent_no", "lang", "source", "chars"))
query("known_words", twin("SELECT lang, word FROM known"))(lambda s: s.known)
query("holdout_words", twin("SELECT lang, word, n FROM holdout"))(lambda s: s.held.select("lang", "word", "n"))
query("candidates", twin("SELECT lang, v, k FROM candidates"))(lambda s: s.candidates)
query("truth_uw", twin("SELECT lang, v FROM truth"))(lambda s: s.truth)
TYPED = "SELECT lang, v FROM truth WHERE v IN (SELECT v FROM (SELECT unnest(string_split(trim(regexp_replace(lower(text), '[^\\p{L}]+', ' ', 'g')), ' ')) AS v FROM conversations WHERE role = 'user') GROUP BY v HAVING count(*) >= 2)"
query("truth_uw_typed", twin(TYPED))(lambda s: s.truth.join(lexicon.typed_words(s.table("conversations")), "v", "left_semi").select("lang", "v"))
query("gold_tags", twin("SELECT doc_id, sent_no, tags FROM tag_clauses"))(lambda s: s.clauses.select("doc_id", "sent_no", corpus.tags(F.col("gold")).alias("tags")))
query("benchmark_substrings", r"""
SELECT substr(c, i, k) AS v, count(*) AS n FROM (SELECT c, k, unnest(range(1, length(c) - k + 2)) AS i FROM
  (SELECT replace(trim(regexp_replace(unnest(string_split_regex(lower(text), '[.!?\n|;:,]+')), '[^\p{L}]+', ' ', 'g')), ' ', '') AS c FROM benchmark), (SELECT unnest([2, 3, 4]) AS k) WHERE length(c) >= k) GROUP BY v""")(
    lambda s: lexicon.strings(corpus.clauses(s.table("benchmark").select(F.col("item_id").alias("doc_id"), "text", F.lit("x").alias("lang"), F.lit("x").alias("source")))).groupBy("v").agg(F.count("*").alias("n"))
)


def _tiers(s: Setup) -> DataFrame:
    """Documents of each tier, and those of them that the next larger tier lacks (none, if tiers are nested)."""
    ids = {t: corpus.tier(s.docs, t).select("doc_id") for t in TIERS}
    rows = []
    for t, larger in zip(TIERS, (*TIERS[1:], TIERS[-1]), strict=True):
        other = ids[larger].select("doc_id", F.lit(1).alias("there")).distinct()
        rows.append(ids[t].join(other, "doc_id", "left").agg(F.count("*").alias("docs"), F.sum(F.col("there").isNull().cast("long")).alias("outside_next")).select(F.lit(t).alias("tier"), "docs", F.coalesce("outside_next", F.lit(0)).alias("outside_next")))
    return _union(rows)


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


# morphological evidence

query("string_freq", twin("SELECT lang, v, sf FROM counters"))(lambda s: s.counters.select("lang", "v", "sf"))
query("word_ratio_gold", twin("SELECT lang, v, sf, wf, ratio FROM gold_m0"))(lambda s: s.gold_m0)
query("counters_gold", twin("SELECT lang, v, sf, wf, f, l_chars, r_chars, l_edge, r_edge FROM counters"))(lambda s: s.counters.select("lang", "v", "sf", "wf", "f", "l_chars", "r_chars", "l_edge", "r_edge"))
query("feature_counts", twin("SELECT lang, template, key, tag, n FROM feature_counts"))(lambda s: tagger.feature_counts(s.training))
query("tagger_weights_count", twin("SELECT lang, template, key, tag, w FROM weights"))(lambda s: s.weights)
query("tagger_weights")(lambda s: s.perceptron)
query("tagger_weights_mixing")(lambda s: tagger.train_tagger(s.clean_training, epochs=2, letters=60_000, mode="mixing"))
query("conf_full", twin("SELECT doc_id, sent_no, piece, array_to_string(conf, ',') AS conf FROM lists"))(lambda s: s.decoded.select("doc_id", "sent_no", F.col("piece").cast("long").alias("piece"), F.concat_ws(",", F.col("conf").cast("array<string>")).alias("conf")))
query("conf_local", twin("SELECT doc_id, sent_no, piece, string_agg((greatest(eE, eS) - greatest(eB, eM))::VARCHAR, ',' ORDER BY i) AS conf FROM emissions e JOIN numbered p ON e.id = p.id GROUP BY doc_id, sent_no, piece"))(
    lambda s: tagger.boundary_confidence(s.pieces, s.weights.where(F.col("template") < tagger.BIGRAM).union(_flat(s))).select("doc_id", "sent_no", F.col("piece").cast("long").alias("piece"), F.concat_ws(",", F.col("conf").cast("array<string>")).alias("conf"))
)


_CONF = "SELECT doc_id, sent_no, piece, array_to_string(conf, ',') AS conf FROM lists"
_BAD = " OR ".join(f"(key = '{k}' AND tag NOT IN ({', '.join(repr(t) for t in to)}))" for k, to in tagger.LEGAL.items())


def _conf(decoded: DataFrame) -> DataFrame:
    return decoded.select("doc_id", "sent_no", F.col("piece").cast("long").alias("piece"), F.concat_ws(",", F.col("conf").cast("array<string>")).alias("conf"))


query("conf_legal", twin(_CONF).replace("FROM weights GROUP BY ALL", f"FROM (SELECT * REPLACE (CASE WHEN template = {tagger.BIGRAM} AND ({_BAD}) THEN {tagger.ILLEGAL} ELSE w END AS w) FROM weights) GROUP BY ALL"))(
    lambda s: _conf(tagger.boundary_confidence(s.pieces, tagger.legal_only(s.weights)))
)
query("conf_single_letters", twin(_CONF).replace("FROM weights GROUP BY ALL", f"FROM (SELECT * FROM weights WHERE template IN ({', '.join(str(t) for t, o in enumerate(tagger.TEMPLATES) if len(o) == 1)}, {tagger.BIGRAM})) GROUP BY ALL"))(
    lambda s: _conf(tagger.boundary_confidence(s.pieces, tagger.single_letters(s.weights)))
)


def _flat(s: Setup) -> DataFrame:
    """Tag bigrams of no weight: the confidence of a place then depends on its letters alone."""
    each = F.explode(F.array(*[F.struct(F.lit(a).alias("key"), F.lit(b).alias("tag")) for a in f"-{tagger.TAGS}" for b in tagger.TAGS]))
    return s.weights.select("lang").distinct().select("lang", F.lit(tagger.BIGRAM).alias("template"), each.alias("x")).select("lang", "template", "x.key", "x.tag", F.lit(0).cast("long").alias("w"))


T_WORDS = "SELECT lang, unnest(string_split(trim(array_to_string(list_transform(range(1, n + 1), lambda i: CASE WHEN conf[i] > 0 THEN substr(chars, i, 1) || ' ' ELSE substr(chars, i, 1) END), '')), ' ')) AS word FROM lists"
query("segment_words", twin(f"SELECT lang, word, count(*) AS n FROM ({T_WORDS}) GROUP BY lang, word"))(lambda s: occurrences.words_from_confidence(s.decoded).select("lang", F.explode("ws").alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n")))
query(
    "segment_prf",
    twin("""
SELECT lang, gold_words, found_words, right_words AS "right", round(right_words / found_words, 6) AS precision, round(right_words / gold_words, 6) AS recall, round(2 * right_words / (found_words + gold_words), 6) AS f1
FROM (SELECT lang, sum(len(g))::BIGINT AS gold_words, sum(len(t))::BIGINT AS found_words, sum(len(list_intersect(g, t)))::BIGINT AS right_words FROM (
  SELECT lang, list_transform(range(1, len(ge) + 1), lambda k: (CASE WHEN k = 1 THEN 0 ELSE ge[k - 1] END) || '-' || ge[k]) AS g, list_transform(range(1, len(te) + 1), lambda k: (CASE WHEN k = 1 THEN 0 ELSE te[k - 1] END) || '-' || te[k]) AS t
  FROM (SELECT lang, list_filter(range(1, n + 1), lambda i: substr(tags, i, 1) IN ('E', 'S') OR i = n) AS ge, list_filter(range(1, n + 1), lambda i: conf[i] > 0 OR i = n) AS te FROM lists)) GROUP BY lang)"""),
)(lambda s: _prf(s, s.weights))


def _prf(s: Setup, weights: DataFrame) -> DataFrame:
    decoded = cut(tagger.boundary_confidence(s.pieces, weights))
    gold = decoded.withColumn("conf", F.transform(F.split("tags", ""), lambda t: F.when(t.isin("E", "S"), 1).otherwise(-1)))
    keys = ("doc_id", "sent_no", "piece")
    return evaluate.segment_prf(tagger.confidence_spans(gold, keys), tagger.confidence_spans(decoded, keys))


query("segment_prf_perceptron")(lambda s: _prf(s, s.perceptron))
query("segment_prf_local")(lambda s: _prf(s, cut(tagger.train_local(s.clean_training, letters=60_000))))
query("word_ratio_perceptron")(lambda s: evidence.word_ratio(s.p_counters))
query("tolerant_ratio_perceptron")(lambda s: evidence.tolerant_word_ratio(s.p_counters, TOLERATED))
query("curves_perceptron")(lambda s: _perceptron_curves(s))


def _perceptron_curves(s: Setup) -> DataFrame:
    """The ratios' curves in short, by the averaged perceptron."""
    counters = cut(s.p_counters)
    ratios = {"m0": evidence.word_ratio(counters), "m1": evidence.tolerant_word_ratio(counters, TOLERATED)}
    return evaluate.pr_summary(_union([evaluate.pr_curve(_score(r, "ratio"), s.truth, method=name) for name, r in ratios.items()]))


query("definition_agreement")(lambda s: tagger.agreement(tagger.boundary_confidence(s.pieces, s.weights, tag_path=True)))
query("word_ratio", twin("SELECT lang, v, sf, wf, wf / sf AS ratio FROM t_counters"))(lambda s: evidence.word_ratio(s.t_counters))
query("tolerant_ratio", twin(f"SELECT lang, v, sf, gwf_{TOLERATED} AS gwf, gwf_{TOLERATED} / sf AS ratio FROM t_counters"))(lambda s: evidence.tolerant_word_ratio(s.t_counters, TOLERATED))
query("tolerant_ratio_sweep", twin(" UNION ALL ".join(f"SELECT lang, v, sf, {th}::BIGINT AS th, gwf_{th} AS gwf, gwf_{th} / sf AS ratio FROM t_counters" for th in COSTS)))(lambda s: evidence.tolerant_sweep(s.t_counters, COSTS))
query("tolerant_ratio_unordered", twin(f"SELECT lang, v, count(*) AS sf, count(*) FILTER (WHERE greatest(-out, inn) <= {TOLERATED}) AS gwf, count(*) FILTER (WHERE greatest(-out, inn) <= {TOLERATED}) / count(*) AS ratio FROM t_occ GROUP BY lang, v"))(
    lambda s: evidence.tolerant_word_ratio(occurrences.count_all(occurrences.occurrences(s.decoded.select("lang", "chars", "conf"), s.candidates), (TOLERATED,), require_order=False, neighbors=False), TOLERATED)
)
query("word_ratio_min_sf", twin("SELECT lang, v, sf, wf, ratio FROM m0 WHERE sf >= 15"))(lambda s: evidence.word_ratio(s.t_counters, evidence.MIN_FREQUENCY["MIDDLE"]))
query("open_vocabulary", twin("SELECT lang, v, count(*) AS sf FROM (SELECT lang, substr(chars, i, k) AS v FROM (SELECT lang, chars, k, unnest(range(1, n - k + 2)) AS i FROM clauses, (SELECT unnest([2, 3, 4]) AS k) WHERE n >= k)) GROUP BY lang, v HAVING count(*) >= 50"))(
    lambda s: open_vocabulary(lexicon.strings(s.clauses), 50)
)

# distributional evidence

query("neighbor_variety", twin("SELECT lang, v, l_variety, r_variety, variety FROM d0"))(lambda s: s.d0)
query("neighbor_variety_edge_distinct", twin("SELECT lang, v, l_chars + least(l_edge, 1) AS l_variety, r_chars + least(r_edge, 1) AS r_variety, least(l_chars + least(l_edge, 1), r_chars + least(r_edge, 1)) AS variety FROM counters"))(lambda s: evidence.neighbor_variety(s.counters, distinct_edge=True))
query("neighbor_variety_exact", twin("SELECT lang, v, l_variety, r_variety, variety FROM d0"))(lambda s: evidence.neighbor_variety(occurrences.count_all(s.occurrences)))
query("neighbor_variety_approx")(lambda s: evidence.neighbor_variety(occurrences.count_all(s.occurrences, approx=0.05)))
ADHESIVE = """
SELECT lang, ch, side FROM (SELECT a.lang, ch, side, row_number() OVER (PARTITION BY a.lang, side ORDER BY least(n, inside) DESC, ch) AS rank FROM
  (SELECT lang, substr(word, 1, 1) AS ch, 'head' AS side, sum(n) AS inside FROM words WHERE length(word) > 1 GROUP BY ALL UNION ALL SELECT lang, substr(word, length(word), 1), 'tail', sum(n) FROM words WHERE length(word) > 1 GROUP BY ALL) a
  JOIN words w ON w.lang = a.lang AND w.word = a.ch) WHERE rank <= 10"""
query("adhesive_letters", twin(ADHESIVE))(lambda s: lexicon.adhesive(s.words))
FILTERED = f"""
SELECT d.lang, d.v, l_variety, r_variety, variety FROM (SELECT *, EXISTS (SELECT 1 FROM ({ADHESIVE}) a WHERE side = 'head' AND a.lang = d0.lang AND ch = substr(d0.v, 1, 1)) AS h,
  EXISTS (SELECT 1 FROM ({ADHESIVE}) a WHERE side = 'tail' AND a.lang = d0.lang AND ch = substr(d0.v, length(d0.v), 1)) AS t,
  (lang, substr(v, 2)) IN (SELECT (lang, word) FROM known) AS tp, (lang, substr(v, 1, length(v) - 1)) IN (SELECT (lang, word) FROM known) AS hp,
  length(v) = 2 OR (lang, substr(v, 2, length(v) - 2)) IN (SELECT (lang, word) FROM known) AS mp FROM d0) d WHERE NOT ((h AND tp) OR (t AND hp) OR (h AND t AND mp))"""
query("neighbor_variety_filtered", twin(FILTERED))(lambda s: lexicon.adhesive_filter(s.d0, lexicon.adhesive(s.words), s.known))
query("adhesive_losses", twin(f"SELECT lang, count(*) AS lost FROM truth WHERE (lang, v) IN (SELECT (lang, v) FROM d0) AND (lang, v) NOT IN (SELECT (lang, v) FROM ({FILTERED})) GROUP BY lang"))(
    lambda s: s.truth.join(s.d0, ["lang", "v"], "left_semi").join(lexicon.adhesive_filter(s.d0, lexicon.adhesive(s.words), s.known), ["lang", "v"], "left_anti").groupBy("lang").agg(F.count("*").alias("lost"))
)
query("frames_gold", twin(gold("SELECT lang, frame_id, w_l, w_r, n_matched FROM frames")))(lambda s: s.gold_frames)
query("frames", twin("SELECT lang, frame_id, w_l, w_r, n_matched FROM frames"))(lambda s: s.frames)
query("frame_profile", twin("""
SELECT f.lang, frames, with_longer_word, edges, top_member FROM
  (SELECT lang, count(DISTINCT frame_id) AS frames, count(DISTINCT frame_id) FILTER (WHERE length(w) > 1) AS with_longer_word, count(*) FILTER (WHERE w = '#') AS edges FROM (SELECT lang, frame_id, unnest([w_l, w_r]) AS w FROM frames) GROUP BY lang) f
  JOIN (SELECT lang, w AS top_member FROM (SELECT lang, w, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, w DESC) AS r FROM (SELECT lang, unnest([w_l, w_r]) AS w FROM frames) GROUP BY lang, w) WHERE r = 1) t ON f.lang = t.lang"""))(lambda s: evaluate.frame_profile(s.frames))
query("frame_counts", twin("SELECT lang, v, frame_id, t, f FROM framed"))(lambda s: evidence.frame_rows(s.framed_runs(s.tagger_texts, _pairs(s.frames)), s.candidates, s.frames, s.few_candidates).select("lang", "v", "frame_id", "t", "f"))
query("frame_vector", twin(f"SELECT a.lang, a.v, a.f, string_agg(coalesce(x.t, 0)::VARCHAR, ',' ORDER BY i) AS t FROM aligned a CROSS JOIN (SELECT unnest(range(1, {evidence.FRAMES + 1})) AS i) LEFT JOIN framed x ON x.lang = a.lang AND x.v = a.v AND x.frame_id = i GROUP BY a.lang, a.v, a.f"))(
    lambda s: s.vectors.select("lang", "v", "f", F.concat_ws(",", F.col("t").cast("array<string>")).alias("t"))
)
query("frame_variety", twin("SELECT lang, v, f, variety FROM d1"))(lambda s: s.d1)
query("frame_variety_gold", twin("SELECT lang, v, f, variety FROM gold_d1"))(lambda s: s.gold_d1)


def _variety_sql(condition: str, extra: str = "") -> str:
    return twin(f"SELECT c.lang, c.v, {extra} coalesce(m.variety, 0)::BIGINT AS variety FROM candidates c LEFT JOIN aligned a ON c.lang = a.lang AND c.v = a.v LEFT JOIN (SELECT lang, v, count(*) AS variety FROM framed WHERE {condition} GROUP BY lang, v) m ON c.lang = m.lang AND c.v = m.v")


def _variety(s: Setup, frames: DataFrame, m: int = evidence.FRAMES) -> DataFrame:
    """Frame variety by other ``frames`` than those of ``s.vectors``."""
    return evidence.frame_variety(evidence.frame_counts(s.framed_runs(s.tagger_texts, _pairs(frames)), s.candidates, frames, m, s.few_candidates), s.candidates)


def _many_frames(s: Setup, frames: DataFrame) -> DataFrame:
    return evidence.frame_variety_rows(evidence.frame_rows(s.framed_runs(s.tagger_texts, _pairs(frames)), s.candidates, frames, s.few_candidates), s.candidates)


F_COLUMN = "coalesce(a.f, 0)::BIGINT AS f,"
query("frame_variety_strict", _variety_sql(f"t * {evidence._share(evidence.FRAME_SHARE).denominator} > f * {evidence._share(evidence.FRAME_SHARE).numerator}", F_COLUMN))(lambda s: evidence.frame_variety(s.vectors, s.candidates, strict=True))
for _th in ("0.02", "0.01", "0.002", "0.001"):
    query(f"frame_variety_th_{_th[2:]}", _variety_sql(f"t * {evidence._share(_th).denominator} >= f * {evidence._share(_th).numerator}", F_COLUMN))(lambda s, th=_th: evidence.frame_variety(s.vectors, s.candidates, th))
query("frame_ablate_raw", _variety_sql("t >= 1"))(lambda s: evidence.raw_variety(s.vectors, s.candidates))
for _m in (10, 25):
    query(f"frame_variety_m{_m}", _variety_sql(f"frame_id <= {_m} AND t * {evidence._share(evidence.FRAME_SHARE).denominator} >= f * {evidence._share(evidence.FRAME_SHARE).numerator}", F_COLUMN))(
        lambda s, m=_m: _variety(s, s.frames.where(F.col("frame_id") <= m), m)
    )
query("frame_variety_m100", _variety_sql("true").replace("FROM framed WHERE true", f"FROM (SELECT h.lang, h.v FROM hits h JOIN ranked_pairs x ON h.lang = x.lang AND h.wl = x.wl AND h.wr = x.wr AND x.frame_id <= 100 JOIN aligned y ON h.lang = y.lang AND h.v = y.v WHERE h.t * {evidence._share(evidence.FRAME_SHARE).denominator} >= y.f * {evidence._share(evidence.FRAME_SHARE).numerator})"))(
    lambda s: _many_frames(s, cut(evidence.induce_frames(s.seed_pairs, 100)))
)
query("frame_variety_from_sample", twin(f"""
SELECT c.lang, c.v, coalesce(a.f, 0)::BIGINT AS f, coalesce(m.variety, 0)::BIGINT AS variety FROM candidates c LEFT JOIN aligned a ON c.lang = a.lang AND c.v = a.v
LEFT JOIN (SELECT h.lang, h.v, count(*) AS variety FROM hits h JOIN frames_z x ON x.tier = 'MIDDLE' AND h.lang = x.lang AND wl = w_l AND wr = w_r JOIN aligned y ON h.lang = y.lang AND h.v = y.v
  WHERE t * {evidence._share(evidence.FRAME_SHARE).denominator} >= f * {evidence._share(evidence.FRAME_SHARE).numerator} GROUP BY h.lang, h.v) m ON c.lang = m.lang AND c.v = m.v"""))(
    lambda s: _variety(s, s.sample_frames)
)
query("frames_sample_overlap", twin("SELECT a.lang, count(*) AS frames, count(b.frame_id) AS shared FROM frames a LEFT JOIN (SELECT * FROM frames_z WHERE tier = 'MIDDLE') b ON a.lang = b.lang AND a.w_l = b.w_l AND a.w_r = b.w_r GROUP BY a.lang"))(
    lambda s: s.frames.select("lang", "w_l", "w_r").join(s.sample_frames.select("lang", "w_l", "w_r", F.lit(1).alias("both")), ["lang", "w_l", "w_r"], "left").groupBy("lang").agg(F.count("*").alias("frames"), F.count("both").alias("shared"))
)
query("frame_ablate_nopair", twin("SELECT c.lang, c.v, coalesce(n, 0)::BIGINT AS variety FROM candidates c LEFT JOIN (SELECT lang, v, least(count(DISTINCT wl), count(DISTINCT wr)) AS n FROM hits GROUP BY lang, v) h ON c.lang = h.lang AND c.v = h.v"))(
    lambda s: s.candidates.select("lang", "v").join(evidence._hits(s.runs, s.candidates, None).groupBy("lang", "v").agg(F.least(F.count_distinct("wl"), F.count_distinct("wr")).alias("n")), ["lang", "v"], "left").select("lang", "v", F.coalesce("n", F.lit(0)).alias("variety"))
)
query("frame_ablate_all_pairs", twin("SELECT c.lang, c.v, coalesce(n, 0)::BIGINT AS variety FROM candidates c LEFT JOIN (SELECT lang, v, count(*) AS n FROM hits GROUP BY lang, v) h ON c.lang = h.lang AND c.v = h.v"))(
    lambda s: s.candidates.select("lang", "v").join(_all_pairs(s), ["lang", "v"], "left").select("lang", "v", F.coalesce("n", F.lit(0)).alias("variety"))
)
query("frame_ablate_noedge", _variety_sql(f"w_l <> '#' AND w_r <> '#' AND t * {evidence._share(evidence.FRAME_SHARE).denominator} >= f * {evidence._share(evidence.FRAME_SHARE).numerator}", F_COLUMN).replace("SELECT h.lang, h.v, frame_id, t, f FROM", "SELECT h.lang, h.v, frame_id, w_l, w_r, t, f FROM"))(
    lambda s: _variety(s, s.frames.where("w_l <> '#' and w_r <> '#'"))
)
query("frame_ablate_left", twin(_left := f"""
SELECT c.lang, c.v, coalesce(n, 0)::BIGINT AS variety FROM candidates c LEFT JOIN (SELECT h.lang, h.v, count(*) AS n FROM (SELECT lang, v, wl, sum(t) AS t FROM hits GROUP BY ALL) h JOIN (SELECT DISTINCT lang, w_l FROM frames) x ON x.lang = h.lang AND w_l = wl
  JOIN aligned a ON a.lang = h.lang AND a.v = h.v WHERE t * {evidence._share(evidence.FRAME_SHARE).denominator} >= f * {evidence._share(evidence.FRAME_SHARE).numerator} GROUP BY h.lang, h.v) h ON c.lang = h.lang AND c.v = h.v"""))(lambda s: _one_side(s, "wl", "w_l"))
query("frame_ablate_right", twin(_left.replace("wl", "wr").replace("w_l", "w_r")))(lambda s: _one_side(s, "wr", "w_r"))


def _all_pairs(s: Setup) -> DataFrame:
    """``(lang, v, n)``: distinct pairs of words around each candidate."""
    if s.few_candidates:
        return evidence.distinct_pairs(occurrences.neighbor_sets(s.tagger_texts, s.candidates))
    return evidence.pair_counts(s.runs, s.candidates, broadcast=False).groupBy("lang", "v").agg(F.count("*").alias("n"))


def _one_side(s: Setup, run: str, member: str) -> DataFrame:
    members = s.frames.select("lang", F.col(member).alias(run)).distinct()
    pairs = evidence.pair_counts(s.framed_runs(s.tagger_texts, members), s.candidates, "left" if run == "wl" else "right", s.few_candidates)
    found = pairs.join(F.broadcast(members), ["lang", run]).where(evidence.matches_frame()).groupBy("lang", "v").agg(F.count("*").alias("n"))
    return s.candidates.select("lang", "v").join(found, ["lang", "v"], "left").select("lang", "v", F.coalesce("n", F.lit(0)).alias("variety"))


query("frames_from_dictionary", twin(f"""
SELECT lang, frame_id, wl AS w_l, wr AS w_r, n_matched FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n_matched DESC, shares DESC, ts DESC, wl, wr) AS frame_id FROM (
  SELECT lang, wl, wr, count(*) AS n_matched, sum((t * 1000000) // f) AS shares, sum(t) AS ts FROM (SELECT *, sum(t) OVER (PARTITION BY lang, v) AS f FROM (SELECT r.lang, r.v, wl, wr, count(*) AS t FROM runs r JOIN known k ON r.lang = k.lang AND r.v = k.word GROUP BY ALL))
  WHERE t * {evidence._share(STRICT_SHARE).denominator} >= f * {evidence._share(STRICT_SHARE).numerator} GROUP BY lang, wl, wr)) WHERE frame_id <= {evidence.FRAMES}"""))(
    lambda s: s.frames_of_many(s.known.withColumnRenamed("word", "v"), STRICT_SHARE)
)
query("frame_coverage", twin(f"SELECT p.lang, frame_id, least(length(v), 5) AS length, count(*) AS matched FROM seed_pairs p JOIN frames x ON p.lang = x.lang AND wl = w_l AND wr = w_r WHERE t * {evidence._share(evidence.FRAME_SHARE).denominator} >= f * {evidence._share(evidence.FRAME_SHARE).numerator} GROUP BY ALL"))(
    lambda s: evaluate.frame_coverage(s.seed_pairs, s.frames, evidence.matches_frame())
)

# blends

query("blend_m0", twin("SELECT lang, v, morph, dist, score FROM c0"))(lambda s: evidence.blend(s.both().m0, s.d1))
query("blend_m0_gold", twin("SELECT lang, v, morph, dist, score FROM gold_c0"))(lambda s: evidence.blend(s.gold_m0, s.gold_d1))
C1 = f"""
SELECT coalesce(m.lang, d.lang) AS lang, coalesce(m.v, d.v) AS v, coalesce(gwf_{TOLERATED} / sf, 0) AS morph, coalesce(variety, 0) AS dist, 50.0::DOUBLE * coalesce(gwf_{TOLERATED} / sf, 0) + 0.8::DOUBLE * coalesce(variety, 0) AS score
FROM t_counters m FULL JOIN d1 d ON m.lang = d.lang AND m.v = d.v"""
query("blend_m1", twin(f"SELECT * FROM ({C1})"))(lambda s: evidence.blend(s.both().m1, s.d1))
GRID = [(50.0, 0.0), (50.0, 0.4), (50.0, 0.8), (25.0, 0.8), (0.0, 0.8)]
query("blend_sweep", twin(" UNION ALL ".join(f"SELECT lang, v, {a}::DOUBLE AS w_morph, {b}::DOUBLE AS w_dist, {a}::DOUBLE * morph + {b}::DOUBLE * dist AS score FROM c0" for a, b in GRID)))(lambda s: evidence.blend_sweep(s.both().m0, s.d1, GRID))

# curves and reports

_scores = {
    "m0": (lambda s: _score(s.m0, "ratio"), "SELECT lang, v, ratio AS score FROM m0"),
    "d0": (lambda s: _score(s.d0, "variety"), "SELECT lang, v, variety AS score FROM d0"),
    "d1": (lambda s: _score(s.d1, "variety"), "SELECT lang, v, variety AS score FROM d1"),
    "c0": (lambda s: _score(evidence.blend(s.both().m0, s.d1), "score"), "SELECT lang, v, score FROM c0"),
    "m1": (lambda s: _score(s.m1, "ratio"), f"SELECT lang, v, gwf_{TOLERATED} / sf AS score FROM t_counters"),
    "c1": (lambda s: _score(evidence.blend(s.both().m1, s.d1), "score"), f"SELECT lang, v, score FROM ({C1})"),
}
for _name, (_build, _sql) in _scores.items():
    query(f"pr_{_name}", pr(_sql, _name))(lambda s, b=_build, n=_name: evaluate.pr_curve(b(s), s.truth, method=n))
_gold_scores = {
    "m0_gold": (lambda s: _score(s.gold_m0, "ratio"), "SELECT lang, v, ratio AS score FROM gold_m0"),
    "d1_gold": (lambda s: _score(s.gold_d1, "variety"), "SELECT lang, v, variety AS score FROM gold_d1"),
    "c0_gold": (lambda s: _score(evidence.blend(s.gold_m0, s.gold_d1), "score"), "SELECT lang, v, score FROM gold_c0"),
}
for _name, (_build, _sql) in _gold_scores.items():
    query(f"pr_{_name}", pr(_sql, _name))(lambda s, b=_build, n=_name: evaluate.pr_curve(b(s), s.truth, method=n))
query("pr_d0_filtered", pr(f"SELECT lang, v, variety AS score FROM ({FILTERED})", "d0_filtered"))(lambda s: evaluate.pr_curve(_score(lexicon.adhesive_filter(s.d0, lexicon.adhesive(s.words), s.known), "variety"), s.truth, method="d0_filtered"))
query("pr_truth_typed", pr("SELECT lang, v, variety AS score FROM d1", "d1_typed", TYPED))(lambda s: evaluate.pr_curve(_score(s.d1, "variety"), s.truth.join(lexicon.typed_words(s.table("conversations")), "v", "left_semi").select("lang", "v"), method="d1_typed"))


def _with_known(s: Setup) -> DataFrame:
    """Neighbour variety of all short strings of the test sentences, known words among them."""
    strings = cut(lexicon.substrings(s.tests).select("lang", "v"))
    counted = occurrences.count_all(occurrences.occurrences(occurrences.gold_confidence(s.clauses), strings), code_range=s.plan.codes)
    known = s.known.join(strings, (s.known.lang == strings.lang) & (s.known.word == strings.v), "left_semi")
    return evaluate.pr_curve(_score(evidence.neighbor_variety(counted), "variety"), s.truth, known, method="d0_known")


query("pr_known_included", pr("""SELECT lang, v, least(count(DISTINCT lch) + count(*) FILTER (WHERE lch IS NULL), count(DISTINCT rch) + count(*) FILTER (WHERE rch IS NULL)) AS score FROM (
  SELECT w.lang, w.v, lch, rch FROM (SELECT lang, substr(chars, i, k) AS v, CASE WHEN i > 1 THEN substr(chars, i - 1, 1) END AS lch, CASE WHEN i + k - 1 < n THEN substr(chars, i + k, 1) END AS rch
  FROM (SELECT lang, chars, n, k, unnest(range(1, n - k + 2)) AS i FROM masked, (SELECT unnest([2, 3, 4]) AS k) WHERE n >= k)) w JOIN substrings c ON w.lang = c.lang AND w.v = c.v) GROUP BY lang, v""", "d0_known",
    "SELECT lang, v FROM truth UNION SELECT lang, word FROM known WHERE (lang, word) IN (SELECT (lang, v) FROM substrings)"))(_with_known)
query("uw_frequency_hist", twin(f"""
SELECT tier, lang, bin, count(*) AS n FROM (SELECT t.tier, u.lang, u.v, CASE WHEN c.sf IS NULL THEN -1 ELSE length(c.sf::VARCHAR) - 1 END AS bin
FROM truth u CROSS JOIN (SELECT unnest(['SMALL', 'MIDDLE', 'LARGE']) AS tier) t LEFT JOIN (
  SELECT tier, w.lang, w.v, count(*) AS sf FROM (SELECT lang, substr(chars, i, k) AS v, h FROM (SELECT lang, chars, k, {_TIER} AS h, unnest(range(1, n - k + 2)) AS i FROM clauses, (SELECT unnest([2, 3, 4]) AS k) WHERE n >= k)) w
  JOIN truth x ON w.lang = x.lang AND w.v = x.v JOIN (VALUES ('SMALL', 100), ('MIDDLE', 10), ('LARGE', 1)) m(tier, m) ON h % m = 0 GROUP BY ALL) c ON c.tier = t.tier AND c.lang = u.lang AND c.v = u.v) GROUP BY ALL"""))(lambda s: _hist(s))


def _hist(s: Setup) -> DataFrame:
    truth, out = cut(s.truth), []
    for t in TIERS:
        part = s.tier(t)
        counted = occurrences.occurrences(occurrences.gold_confidence(part.clauses), truth).groupBy("lang", "v").agg(F.count("*").alias("sf"))
        out.append(evaluate.frequency_histogram(counted, truth).withColumn("tier", F.lit(t)))
    return _union(out)


def _size_effect(s: Setup) -> DataFrame:
    """Best F1, average precision and greatest recall of each method on each tier; candidates, truth and tagger are the whole corpus'.

    Ratios leave out strings under the tier's smallest frequency, also in blends.
    """
    truth, candidates, out = cut(s.truth), s.candidates, []
    for t in TIERS:
        part = s.tier(t)
        part.candidates, part.truth, part.held, part.tests, part.weights, part.seeds = candidates, truth, s.held, s.tests, s.weights, s.seeds
        part.known, part.few_candidates = s.known, s.few_candidates
        if s.few_candidates:
            part.both()
        else:
            part.plan = s.plan
        part.d1 = cut(part.d1)
        part.m0 = evidence.word_ratio(part.t_counters, evidence.TIER_FREQUENCY[t])
        part.m1 = evidence.tolerant_word_ratio(part.t_counters, TOLERATED, evidence.TIER_FREQUENCY[t])
        curves = _union([evaluate.pr_curve(build(part), truth, method=name) for name, (build, _) in _scores.items()])
        out.append(evaluate.pr_summary(curves).withColumn("tier", F.lit(t)))
    return _union(out)


query("size_effect", twin("""
SELECT method, tier, lang, count(*) AS points, round(max(CASE WHEN hit > 0 THEN 2 * precision * recall / (precision + recall) ELSE 0 END), 4) AS best_f1, round(sum(area), 4) AS average_precision, round(max(recall), 4) AS recall_max
FROM (SELECT *, (recall - coalesce(lag(recall) OVER (PARTITION BY method, tier, lang ORDER BY threshold DESC), 0)) * precision AS area FROM points_z) GROUP BY method, tier, lang"""))(_size_effect)
query("band_reliability", twin("""
SELECT 'd1' AS method, CASE WHEN sf < 10 THEN 0 WHEN sf < 100 THEN 1 WHEN sf < 1000 THEN 2 ELSE 3 END::BIGINT AS band, count(*) AS strings, count(u.v) AS true_words, count(*) FILTER (WHERE variety >= 5) AS retrieved, count(u.v) FILTER (WHERE variety >= 5) AS hit
FROM d1 d JOIN t_counters c ON d.lang = c.lang AND d.v = c.v LEFT JOIN truth u ON d.lang = u.lang AND d.v = u.v GROUP BY ALL
UNION ALL SELECT 'm0', CASE WHEN c.sf < 10 THEN 0 WHEN c.sf < 100 THEN 1 WHEN c.sf < 1000 THEN 2 ELSE 3 END, count(*), count(u.v), count(*) FILTER (WHERE ratio >= 0.5), count(u.v) FILTER (WHERE ratio >= 0.5)
FROM m0 d JOIN t_counters c ON d.lang = c.lang AND d.v = c.v LEFT JOIN truth u ON d.lang = u.lang AND d.v = u.v GROUP BY ALL"""))(
    lambda s: evaluate.pr_by_band(_score(s.both().d1, "variety"), s.t_counters, s.truth, 5, "d1").union(evaluate.pr_by_band(_score(s.m0, "ratio"), s.t_counters, s.truth, 0.5, "m0"))
)
ERRORS = "SELECT lang, rank, v, score FROM (SELECT lang, v, round(variety, 6)::DOUBLE AS score, row_number() OVER (PARTITION BY lang ORDER BY variety DESC, v) AS rank FROM d1 WHERE (lang, v) NOT IN (SELECT (lang, v) FROM truth)) WHERE rank <= 10"
query("error_table", twin(f"SELECT e.lang, rank, e.v, score, round(ratio, 6) AS other FROM ({ERRORS}) e LEFT JOIN m0 m ON e.lang = m.lang AND e.v = m.v"))(lambda s: evaluate.error_examples(_score(s.both().d1, "variety"), _score(s.m0, "ratio"), s.truth))
query("error_typology", twin(f"""
SELECT e.lang, CASE WHEN c.v IS NULL THEN 'fragment' ELSE 'compound' END AS kind, count(*) AS n FROM ({ERRORS.replace('<= 10', '<= 100')}) e LEFT JOIN (
  SELECT DISTINCT lang, v FROM (SELECT a.lang, a.word || b.word AS v FROM short a JOIN short b ON a.lang = b.lang UNION ALL SELECT a.lang, a.word || b.word || c.word FROM short a JOIN short b ON a.lang = b.lang AND length(a.word || b.word) < 4 JOIN short c ON a.lang = c.lang AND length(a.word || b.word || c.word) <= 4)) c
  ON e.lang = c.lang AND e.v = c.v GROUP BY ALL"""))(
    lambda s: evaluate.error_typology(cut(evaluate.error_examples(_score(s.both().d1, "variety"), _score(s.m0, "ratio"), s.truth, 100)), s.known)
)
_top = lambda scores: f"SELECT lang, v FROM (SELECT lang, v, row_number() OVER (PARTITION BY lang ORDER BY round(score, 6) DESC, v) AS r FROM ({scores})) WHERE r <= 200 AND (lang, v) NOT IN (SELECT (lang, v) FROM truth)"
query("error_overlap", twin(f"SELECT coalesce(a.lang, b.lang) AS lang, count(a.v) AS first_errors, count(b.v) AS second_errors, count(a.v || b.v) AS \"both\", round(count(a.v || b.v) / count(*), 6) AS jaccard FROM ({_top(_scores['m0'][1])}) a FULL JOIN ({_top(_scores['d1'][1])}) b ON a.lang = b.lang AND a.v = b.v GROUP BY ALL"))(
    lambda s: evaluate.error_overlap(_score(s.both().m0, "ratio"), _score(s.d1, "variety"), s.truth)
)
query("state_cost", twin(f"SELECT lang, count(*) AS strings, sum(e)::BIGINT AS neighbor_entries, sum(e)::BIGINT * 16 AS neighbor_bytes, count(*) * {8 * evidence.FRAMES} AS frame_bytes FROM (SELECT lang, v, count(DISTINCT coalesce(lch, '#')) + count(DISTINCT coalesce(rch, '#')) AS e FROM occ GROUP BY lang, v) GROUP BY lang"))(lambda s: evaluate.state_cost(s.occurrences))
query("decode_rate")(lambda s: s.decoded.groupBy("lang").agg(F.count("*").alias("pieces"), F.sum(F.size("conf")).alias("letters"), F.sum(F.size(F.filter("conf", lambda x: x > 0))).alias("boundaries")))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: (lambda spark, sf_dir, b=build: b(Setup(spark, sf_dir))) for name, (build, _) in QUERIES.items()} | surface.queries()


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in QUERIES.items() if sql} | surface.oracle_sql()
