"""The corpus: tables, clauses without delimiters, page text, nested tiers, test sentences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from wordmine.functions.runtime import cut, written

#: Clauses end at these; variant with hard breaks: at anything but letters and blanks.
DELIMITERS = r"[.!?\n|;:,]+"
HARD_BREAKS = r"[^\p{L} \t]+"
EDGE = "#"
#: Sources for which test sentences are looked for below a bound each.
FEW_SOURCES = 1_000

DOCUMENTS = T.StructType([T.StructField(n, t) for n, t in (("doc_id", T.LongType()), ("text", T.StringType()), ("lang", T.StringType()), ("source", T.StringType()), ("n_chars", T.LongType()))])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_word_list(spark: SparkSession, path: str, lang: str) -> DataFrame:
    """A dictionary file, one word a line."""
    return spark.read.text(path).select(F.lit(lang).alias("lang"), F.lower(F.trim("value")).alias("word")).where("word <> ''").distinct()


def read_documents(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Documents from Parquet, JSON lines, CSV or plain text (a file a document), with the fixed schema."""
    if fmt == "text":
        whole = spark.read.text(path, wholetext=True)
        return whole.select(F.xxhash64("value").alias("doc_id"), F.col("value").alias("text"), F.lit(None).cast("string").alias("lang"), F.lit(None).cast("string").alias("source"), F.length("value").cast("long").alias("n_chars"))
    reader = spark.read.schema(DOCUMENTS)
    return {"parquet": reader.parquet, "json": reader.json, "csv": lambda p: reader.option("header", True).option("multiLine", True).option("escape", '"').csv(p)}[fmt](path)


def strip_page(html: Column) -> Column:
    """Text of a page: scripts, styles, comments and tags go, entities become characters, blanks shrink."""
    bare = F.regexp_replace(html, r"(?s)<(script|style)\b.*?</(script|style)>", " ")
    bare = F.regexp_replace(bare, r"(?s)<!--.*?-->", " ")
    bare = F.regexp_replace(bare, r"<[^>]*>", " ")
    for entity, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        bare = F.replace(bare, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(bare, r"\s+", " "))


def clauses(docs: DataFrame, delimiters: str = DELIMITERS) -> DataFrame:
    """``(doc_id, sent_no, lang, source, chars, gold, n)``: clauses in lower case; ``gold`` has the blanks, ``chars`` not.

    A clause without a letter is dropped. No method looks at ``gold``; trainer, measures and the gold tagger do.
    """
    # letters are looked for below the generator, where a filter on its rows doesn't repeat the search
    golds = F.transform(F.split(F.lower("text"), delimiters, -1), lambda part: F.trim(F.regexp_replace(part, r"[^\p{L}]+", " ")))
    gold = docs.select("doc_id", "lang", "source", F.posexplode(golds).alias("pos", "gold")).where("gold <> ''").withColumn("sent_no", (F.col("pos") + 1).cast("long"))
    return _with_letters(gold)


def _with_letters(gold: DataFrame) -> DataFrame:
    chars = F.replace("gold", F.lit(" "), F.lit(""))
    n = F.col("n") if "n" in gold.columns else F.length(chars).cast("long").alias("n")
    return gold.select("doc_id", "sent_no", "lang", "source", chars.alias("chars"), "gold", n)


def stored(found: DataFrame) -> DataFrame:
    """The clauses ``found``, cut out of the texts once and written, for plans that scan them several times; letters are made from ``gold`` again, ``n`` is kept."""
    return _with_letters(written(found.select("doc_id", "sent_no", "lang", "source", "gold", "n"), "clauses", "zstd"))


def pieces(found: DataFrame, limit: int = 512) -> DataFrame:
    """Clauses with the letters cut every ``limit``: ``piece`` numbers the parts. The tagger sees at most that many at once."""
    at = F.expr(f"sequence(0, cast((n - 1) div {limit} as int))")
    parts = found.withColumn("piece", F.explode(at))
    part = lambda c: F.substr(c, F.col("piece") * limit + 1, F.lit(limit))
    return parts.select("doc_id", "sent_no", "piece", "lang", part(F.col("chars")).alias("chars"), part(tags(F.col("gold"))).alias("tags"))


def gold_mask(gold: Column) -> Column:
    """A digit a letter: 1 where a word ends after it."""
    return F.regexp_replace(F.regexp_replace(F.concat(gold, F.lit(" ")), r"\p{L} ", "1"), r"\p{L}", "0")


def tags(gold: Column) -> Column:
    """B, M, E or S for each letter."""
    one = lambda w: F.when(F.length(w) == 1, "S").otherwise(F.concat(F.lit("B"), F.repeat(F.lit("M"), F.length(w) - 2), F.lit("E")))
    return F.array_join(F.transform(F.split(gold, " "), one), "")


def tier(docs: DataFrame, name: str, per: int = 10) -> DataFrame:
    """Nested samples by hash of the id: MIDDLE is one in ``per`` documents of LARGE, SMALL one in ``per`` of MIDDLE."""
    hashed = F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 8), 16, 10).cast("long")
    modulus = {"LARGE": 1, "MIDDLE": per, "SMALL": per * per}[name]
    return docs.where(hashed % modulus == 0)


def exact_dedup(docs: DataFrame) -> DataFrame:
    """One document of each text, the one with the smallest id; texts meet as hashes."""
    first = docs.groupBy(F.md5("text").alias("h")).agg(F.min("doc_id").alias("first"))
    return docs.join(first.select("first"), F.col("doc_id") == F.col("first"), "left_semi")


def test_sentences(found: DataFrame, per_source: int = 100, shortest: int = 4, longest: int = 200) -> DataFrame:
    """The first clauses of each source in the order of a hash, of moderate length.

    Clauses with a hash below a bound that leaves four times as many are ranked. Where a source has too few of them, or
    sources are not few, all are.
    """
    rank_by = F.md5(F.concat_ws(":", "doc_id", "sent_no"))
    order = Window.partitionBy("source").orderBy(rank_by, "doc_id", "sent_no")
    fit = found.where(F.col("n").between(shortest, longest))
    totals = cut(fit.groupBy("source").agg(F.count("*").alias("total")))
    ranked = fit
    if totals.limit(FEW_SOURCES + 1).count() <= FEW_SOURCES:
        share = F.lit(4.0 * per_source) / F.col("total")
        bound = F.when(share < 1, F.lpad(F.lower(F.hex((share * (1 << 32)).cast("long"))), 8, "0")).otherwise("g")
        bounds = totals.select(F.col("source").alias("of"), "total", bound.alias("bound"))
        few = cut(fit.join(F.broadcast(bounds), F.col("source").eqNullSafe(F.col("of"))).where(rank_by < F.col("bound")).select(*fit.columns))
        left = few.groupBy("source").agg(F.count("*").alias("left"))
        short = bounds.join(left, F.col("of").eqNullSafe(F.col("source")), "left").where(F.coalesce("left", F.lit(0)) < F.least("total", F.lit(per_source)))
        ranked = few if short.isEmpty() else fit
    return ranked.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= per_source).drop("rank")
