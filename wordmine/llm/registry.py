"""The op queries and their DuckDB twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from wordmine.llm import kd_shards, lm_score, longest_match, pieces, repetition, rules, simhash, surrogates, templates, token_files

#: The key of surrogates in the registered query; a deployment passes its own secret.
DEMO_KEY = "demonstration key"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_file(name: str) -> str:
    from wordmine import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_cross_entropy_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Target: documents labelled as good and not toxic."""
    target = table(spark, sf_dir, "labels").where("quality = 1 and toxic = 0").select("doc_id")
    return lm_score.cross_entropy_difference(table(spark, sf_dir, "documents"), target)


def op2_rule_ensemble(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_longest_match_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return longest_match.token_counts(table(spark, sf_dir, "documents"), longest_match.vocabulary(tokenizer_file("piece_bpe_32k.model")))


def op4_shared_prefix_viterbi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(table(spark, sf_dir, "documents"), pieces.load(tokenizer_file("piece_bpe_32k.model")), keep=["doc_id"])


def op5_template_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return templates.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = token_files.new_folder(spark)
    manifest = token_files.write_files(table(spark, sf_dir, "documents"), folder, tokenizer_file("word_bpe_49k.json"), end_id=2)
    return token_files.read_digests(spark, folder, manifest)


def op7_kd_tree_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kd_shards.assign(table(spark, sf_dir, "documents"), shards=16)


def op8_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"), size=3, max_distance=2)


def op9_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = surrogates.replace_private(table(spark, sf_dir, "documents"), DEMO_KEY)
    return found.select("doc_id", "text", "n_entities", "surrogates")


def op10_repetition_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = repetition.repetition(table(spark, sf_dir, "documents"), keep=["doc_id"])
    first = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return found.select(*first, *(m for m in repetition.MEASURES if m not in first))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ops = (
        op1_cross_entropy_difference, op2_rule_ensemble, op3_longest_match_counts, op4_shared_prefix_viterbi, op5_template_decontamination,
        op6_token_files, op7_kd_tree_shards, op8_simhash_near_dedup, op9_surrogates, op10_repetition_rules,
    )
    return {f.__name__: f for f in ops}


def oracle_sql() -> dict[str, str]:
    return {"op1_cross_entropy_difference": lm_sql(), "op10_repetition_rules": repetition_sql()}


def lm_sql() -> str:
    """Both models by joins and plain counts."""
    k, u = f"{lm_score.PRIOR}::DOUBLE", lm_score.UNITS
    lower = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    loss = lambda c, total, p: f"(CASE WHEN x.a IS NULL THEN 0 ELSE round({u} * ln({total} + {k})) END - round({u} * ln(CASE WHEN x.a IS NULL THEN {p} ELSE {c} + {k} * {p} END)))"
    per = lambda c: f"floor(({c}) * {1_000_000 // u} / n_words) / 1000000"
    return rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {lower} AS s FROM documents),
w AS (SELECT r, doc_id, regexp_extract_all(s, '[^ 	-
]+') AS ws FROM d),
p AS (SELECT r, doc_id, unnest(ws) AS b, unnest(range(1, len(ws) + 1)) AS i FROM w),
x AS (SELECT r, doc_id, b, lag(b) OVER (PARTITION BY r ORDER BY i) AS a FROM p),
good AS (SELECT DISTINCT doc_id FROM labels WHERE quality = 1 AND toxic = 0),
c AS (SELECT b, count(*) AS n, count(good.doc_id) AS g FROM p LEFT JOIN good ON p.doc_id = good.doc_id GROUP BY b),
t AS (SELECT sum(n)::DOUBLE AS n, sum(g)::DOUBLE AS g FROM c),
v AS (SELECT c.b, c.n, c.g, c.n / t.n AS p, (c.g + {k} * (c.n / t.n)) / (t.g + {k}) AS q FROM c, t),
pairs AS (SELECT a, b, count(*) AS n, count(good.doc_id) AS g FROM x LEFT JOIN good ON x.doc_id = good.doc_id WHERE a IS NOT NULL GROUP BY a, b),
s AS (SELECT x.r, count(*) AS n_words, sum({loss("pairs.g", "va.g", "vb.q")}) AS t, sum({loss("pairs.n", "va.n", "vb.p")}) AS b
      FROM x JOIN v vb ON vb.b = x.b LEFT JOIN v va ON va.b = x.a LEFT JOIN pairs ON pairs.a = x.a AND pairs.b = x.b GROUP BY x.r)
SELECT doc_id, coalesce(n_words, 0)::BIGINT AS n_words, {per('t')} AS target_loss, {per('b')} AS background_loss, {per('t - b')} AS difference FROM d LEFT JOIN s ON d.r = s.r"""


def repetition_sql() -> str:
    """Windows as joined strings instead of hashes; the rest of the counts by plain aggregates."""
    lengths = sorted({repetition.BASE_WINDOW, *repetition.NGRAM_LIMITS})
    cover = ", ".join(f"bool_or(n = {n} AND again) AS g{n}" for n in lengths)
    dup = ", ".join(f"coalesce(sum(c) FILTER (WHERE g{n}), 0)::BIGINT AS dup_{n}gram_chars" for n in repetition.NGRAM_LIMITS)
    verdict = " OR ".join([f"100 * dup_line_chars > {round(100 * repetition.LINE_LIMIT)} * word_chars", *(f"100 * dup_{n}gram_chars > {round(100 * v)} * word_chars" for n, v in repetition.NGRAM_LIMITS.items())])
    outs = ", ".join(f"coalesce(dup_{n}gram_chars, 0)::BIGINT AS dup_{n}gram_chars" for n in repetition.NGRAM_LIMITS)
    word = r"[^\x20\x09-\x0D]+"
    return f"""
WITH d AS (SELECT doc_id, row_number() OVER () AS r, coalesce(text, '') AS text FROM documents),
w AS (SELECT r, regexp_extract_all(text, '{word}') AS ws FROM d),
p AS (SELECT r, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM w),
g AS (SELECT r, n, i, array_to_string(ws[i:i + n - 1], ' ') AS s
      FROM (SELECT r, ws, n, unnest(range(1, len(ws) - n + 2)) AS i FROM w, (SELECT unnest({lengths}) AS n) WHERE len(ws) >= n)),
f AS (SELECT r, n, i, count(*) OVER (PARTITION BY r, n, s) > 1 AS twice, row_number() OVER (PARTITION BY r, n, s ORDER BY i) > 1 AS again FROM g),
v AS (SELECT r, n, again, twice, i + unnest(range(0, n)) AS i FROM f WHERE twice),
o AS (SELECT r, i, bool_or(n = {repetition.BASE_WINDOW} AND twice) AS b, {cover} FROM v GROUP BY r, i),
c AS (SELECT p.r, count(*) AS n_words, sum(length(word)) AS word_chars, count(*) FILTER (WHERE b) AS n_repeat_words, {dup}
      FROM (SELECT *, length(word) AS c FROM p) p LEFT JOIN o ON p.r = o.r AND p.i = o.i GROUP BY p.r),
l AS (SELECT r, line, row_number() OVER (PARTITION BY r, line) > 1 AS again,
             length(regexp_replace(line, '[\\x20\\x09-\\x0D]', '', 'g')) AS c
      FROM (SELECT r, unnest(string_split(text, chr(10))) AS line FROM d)),
m AS (SELECT r, count(*) FILTER (WHERE again AND c > 0) AS n_dup_lines, coalesce(sum(c) FILTER (WHERE again), 0) AS dup_line_chars FROM l GROUP BY r),
t AS (SELECT doc_id, coalesce(n_words, 0)::BIGINT AS n_words, coalesce(word_chars, 0)::BIGINT AS word_chars,
             length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(n_dup_lines, 0)::BIGINT AS n_dup_lines,
             coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, coalesce(dup_line_chars, 0)::BIGINT AS dup_line_chars, {outs}
      FROM d LEFT JOIN c ON d.r = c.r LEFT JOIN m ON d.r = m.r),
u AS (SELECT *, n_words < {repetition.MIN_WORDS} OR 100 * n_repeat_words > {repetition.BASE_PERCENT} * n_words AS base_failed FROM t)
SELECT *, NOT (base_failed OR {verdict}) AS kept FROM u"""
