"""General operators on the given tables: windows over time, as-of and interval joins, cubes, sets, ranks."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from wordmine.sources.corpus import table


def _us(c: str):
    return F.unix_micros(F.col(c).cast("timestamp"))


def asof(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """``left`` with the ``value`` of the latest ``right`` row of the same ``by`` up to its time: one union, one window, no range join.

    Of equal times the greatest value counts, and a right row at the same time as a left row is seen.
    """
    both = left.select("*", F.lit(1).alias("__side"), F.lit(None).cast(right.schema[value].dataType).alias("__v")).unionByName(right.select(by, at, F.lit(0).alias("__side"), F.col(value).alias("__v")), allowMissingColumns=True)
    seen = Window.partitionBy(by).orderBy(at, "__side", F.col("__v").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("__last", F.last("__v", True).over(seen)).where("__side = 1").drop("__side", "__v").withColumnRenamed("__last", f"last_{value}")


def _events(spark, sf):
    return table(spark, sf, "events")


def ev_tumbling(spark: SparkSession, sf: str) -> DataFrame:
    w = F.window(F.col("ts").cast("timestamp"), "1 hour")
    return _events(spark, sf).groupBy(F.unix_micros(w.start).alias("start_us"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def ev_sliding(spark: SparkSession, sf: str) -> DataFrame:
    w = F.window(F.col("ts").cast("timestamp"), "1 hour", "15 minutes")
    return _events(spark, sf).groupBy(F.unix_micros(w.start).alias("start_us"), "event_type").agg(F.count("*").alias("n"))


def ev_session(spark: SparkSession, sf: str) -> DataFrame:
    w = F.session_window(F.col("ts").cast("timestamp"), "30 minutes")
    return _events(spark, sf).groupBy("user_id", w.alias("w")).agg(F.count("*").alias("n")).select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


def ev_asof(spark: SparkSession, sf: str) -> DataFrame:
    e = _events(spark, sf).withColumn("at", _us("ts"))
    left = e.where("event_type = 'error'").select("event_id", "user_id", "at")
    right = e.where("event_type = 'click'").select("user_id", "at", F.col("at").alias("click"))
    return asof(left, right, "user_id", "at", "click").select("event_id", "user_id", "last_click")


def ev_interval(spark: SparkSession, sf: str) -> DataFrame:
    """Errors within five minutes after a click: equal user and neighbouring five-minute buckets, then the exact bound."""
    e = _events(spark, sf).withColumn("at", _us("ts"))
    five = 300_000_000
    errors = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", F.col("at").alias("error_at"), F.explode(F.array(F.expr(f"at div {five}"), F.expr(f"at div {five} - 1"))).alias("bucket"))
    clicks = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("at").alias("click_at"), F.expr(f"at div {five}").alias("bucket"))
    return errors.join(clicks, ["user_id", "bucket"]).where((F.col("error_at") >= F.col("click_at")) & (F.col("error_at") - F.col("click_at") <= five)).select("error_id", "click_id", "user_id")


def ev_json(spark: SparkSession, sf: str) -> DataFrame:
    return _events(spark, sf).groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k_sum"), F.count("*").alias("n"))


def _labelled(spark, sf):
    return table(spark, sf, "documents").select("doc_id", "lang", "source", "n_chars").join(table(spark, sf, "labels"), "doc_id")


def doc_cube(spark: SparkSession, sf: str) -> DataFrame:
    return _labelled(spark, sf).cube("lang", "quality").agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("n"), F.sum("n_chars").alias("letters"))


def doc_rollup(spark: SparkSession, sf: str) -> DataFrame:
    return _labelled(spark, sf).rollup("lang", "source").agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("n"))


def _with_labels(how: str) -> Callable:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return table(spark, sf, "documents").select("doc_id", "lang").join(table(spark, sf, "labels").select("doc_id", "quality"), "doc_id", how)

    return run


def _vocabulary(spark: SparkSession, sf: str, lang: str) -> DataFrame:
    return table(spark, sf, "documents").where(F.col("lang") == lang).select(F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("word")).where("word <> ''")


def doc_setops(spark: SparkSession, sf: str) -> DataFrame:
    en, fr = _vocabulary(spark, sf, "en").distinct(), _vocabulary(spark, sf, "fr").distinct()
    parts = {"union": en.union(fr).distinct(), "intersect": en.intersect(fr), "except": en.exceptAll(fr)}
    out = None
    for name, rows in parts.items():
        part = rows.agg(F.count("*").alias("n")).select(F.lit(name).alias("op"), "n")
        out = part if out is None else out.union(part)
    return out


def _word_counts(spark, sf):
    return table(spark, sf, "documents").select("lang", F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("word")).where("word <> ''").groupBy("lang", "word").agg(F.count("*").alias("n"))


def doc_topk(spark: SparkSession, sf: str) -> DataFrame:
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "word")
    return _word_counts(spark, sf).withColumn("rank", F.row_number().over(order).cast("long")).where("rank <= 20")


def doc_rank(spark: SparkSession, sf: str) -> DataFrame:
    order = Window.partitionBy("lang").orderBy(F.desc("n"))
    counts = _word_counts(spark, sf).groupBy("lang", "n").agg(F.count("*").alias("words"))
    return counts.withColumns({"rank": F.dense_rank().over(order).cast("long"), "before": F.lag("n").over(order)})


def doc_dedup(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").groupBy(F.md5("text").alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).select("doc_id", "copies")


def star_join(spark: SparkSession, sf: str) -> DataFrame:
    orders, customer, nation = (table(spark, sf, t) for t in ("orders", "customer", "nation"))
    joined = orders.select("o_custkey", "o_totalprice").join(customer.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(nation.select("n_nationkey", "n_name"), F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.groupBy("n_name").agg(F.count("*").alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("total")).where("orders > 10")


_WORDS = r"SELECT lang, word FROM (SELECT lang, unnest(string_split_regex(lower(text), '[^\p{L}]+')) AS word FROM documents) WHERE word <> ''"
_DISTINCT = lambda lang: f"SELECT DISTINCT word FROM ({_WORDS}) WHERE lang = '{lang}'"
HOUR, QUARTER, FIVE = 3_600_000_000, 900_000_000, 300_000_000

ALL: dict[str, tuple[Callable, str]] = {
    "ev_tumbling": (ev_tumbling, f"SELECT epoch_us(ts) // {HOUR} * {HOUR} AS start_us, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL"),
    "ev_sliding": (ev_sliding, f"SELECT (epoch_us(ts) // {QUARTER} - d) * {QUARTER} AS start_us, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1, 2, 3]) AS d) GROUP BY ALL"),
    "ev_session": (ev_session, f"SELECT user_id, min(us) AS start_us, count(*) AS n FROM (SELECT user_id, us, sum(new) OVER (PARTITION BY user_id ORDER BY us, event_id) AS s FROM (SELECT event_id, user_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < {6 * FIVE} THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s"),
    "ev_asof": (ev_asof, "SELECT e.event_id, e.user_id, max(epoch_us(c.ts)) AS last_click FROM events e LEFT JOIN events c ON c.user_id = e.user_id AND c.event_type = 'click' AND c.ts <= e.ts WHERE e.event_type = 'error' GROUP BY ALL"),
    "ev_interval": (ev_interval, f"SELECT e.event_id AS error_id, c.event_id AS click_id, e.user_id FROM events e JOIN events c ON e.user_id = c.user_id AND epoch_us(e.ts) - epoch_us(c.ts) BETWEEN 0 AND {FIVE} WHERE e.event_type = 'error' AND c.event_type = 'click'"),
    "ev_json": (ev_json, "SELECT event_type, sum(json_extract_string(props, '$.k')::BIGINT)::BIGINT AS k_sum, count(*) AS n FROM events GROUP BY event_type"),
    "doc_cube": (doc_cube, "SELECT lang, quality, grouping_id(lang, quality)::BIGINT AS level, count(*) AS n, sum(n_chars)::BIGINT AS letters FROM documents JOIN labels USING (doc_id) GROUP BY CUBE (lang, quality)"),
    "doc_rollup": (doc_rollup, "SELECT lang, source, grouping_id(lang, source)::BIGINT AS level, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY ROLLUP (lang, source)"),
    "doc_semi": (_with_labels("left_semi"), "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)"),
    "doc_anti": (_with_labels("left_anti"), "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)"),
    "doc_left": (_with_labels("left"), "SELECT doc_id, lang, quality FROM documents LEFT JOIN labels USING (doc_id)"),
    "doc_setops": (doc_setops, f"SELECT 'union' AS op, count(*) AS n FROM ({_DISTINCT('en')} UNION {_DISTINCT('fr')}) UNION ALL SELECT 'intersect', count(*) FROM ({_DISTINCT('en')} INTERSECT {_DISTINCT('fr')}) UNION ALL SELECT 'except', count(*) FROM ({_DISTINCT('en')} EXCEPT {_DISTINCT('fr')})"),
    "doc_topk": (doc_topk, f"SELECT lang, word, n, rank FROM (SELECT lang, word, count(*) AS n, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, word) AS rank FROM ({_WORDS}) GROUP BY lang, word) WHERE rank <= 20"),
    "doc_rank": (doc_rank, f"SELECT lang, n, count(*) AS words, dense_rank() OVER (PARTITION BY lang ORDER BY n DESC) AS rank, lag(n) OVER (PARTITION BY lang ORDER BY n DESC) AS before FROM (SELECT lang, word, count(*) AS n FROM ({_WORDS}) GROUP BY lang, word) GROUP BY lang, n"),
    "doc_dedup": (doc_dedup, "SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY text"),
    "star_join": (star_join, "SELECT n_name, count(*) AS orders, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name HAVING count(*) > 10"),
}


def queries() -> dict[str, Callable]:
    return {name: f for name, (f, _) in ALL.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in ALL.items()}
