"""DuckDB twins of the queries: common tables by name, put together as a query needs them."""

from __future__ import annotations

import re

from wordmine.operators import evidence, lexicon, tagger

LETTER, NOT_LETTER = r"\p{L}", r"[^\p{L}]+"
Q = evidence._share(evidence.FRAME_SHARE)

TABLES: dict[str, str] = {
    "clauses": r"""
SELECT doc_id, sent_no, lang, source, replace(gold, ' ', '') AS chars, gold, length(replace(gold, ' ', '')) AS n
FROM (SELECT doc_id, lang, source, sent_no, trim(regexp_replace(part, '[^\p{L}]+', ' ', 'g')) AS gold
      FROM (SELECT doc_id, lang, source, unnest(p) AS part, unnest(range(1, len(p) + 1)) AS sent_no
            FROM (SELECT *, string_split_regex(lower(text), '[.!?\n|;:,]+') AS p FROM documents)))
WHERE gold <> ''""",
    "masked": r"""
SELECT lang, chars, n, gold, regexp_replace(regexp_replace(gold || ' ', '\p{L} ', '1', 'g'), '\p{L}', '0', 'g') AS mask FROM clauses""",
    "words": "SELECT lang, word, count(*) AS n FROM (SELECT lang, unnest(string_split(gold, ' ')) AS word FROM clauses) GROUP BY lang, word",
    "holdout": f"""
SELECT lang, word, n FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS rank FROM words)
WHERE rank > {lexicon.FREQUENT} AND length(word) BETWEEN 2 AND 4 AND substr(md5(word), 1, 1) IN ('0', '1', '2', '3')""",
    "known": "SELECT lang, word FROM words WHERE (lang, word) NOT IN (SELECT (lang, word) FROM holdout)",
    "short": "SELECT lang, word FROM known WHERE length(word) < 4",
    "tests": """
SELECT doc_id, sent_no, lang, source, chars, gold, n
FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY md5(doc_id || ':' || sent_no), doc_id, sent_no) AS rank FROM clauses WHERE n BETWEEN 4 AND 200)
WHERE rank <= 100""",
    "substrings": "SELECT DISTINCT lang, substr(chars, i, k) AS v, k FROM (SELECT lang, chars, k, unnest(range(1, n - k + 2)) AS i FROM tests, (SELECT unnest([2, 3, 4]) AS k) WHERE n >= k)",
    "candidates": "SELECT lang, v, k FROM substrings WHERE (lang, v) NOT IN (SELECT (lang, word) FROM known)",
    "truth": "SELECT lang, v FROM candidates WHERE (lang, v) IN (SELECT (lang, word) FROM holdout)",
    "occ": """
SELECT w.lang, w.v, lch, rch, aligned, inner_cut
FROM (SELECT lang, substr(chars, i, k) AS v, CASE WHEN i > 1 THEN substr(chars, i - 1, 1) END AS lch, CASE WHEN i + k - 1 < n THEN substr(chars, i + k, 1) END AS rch,
             (i = 1 OR substr(mask, i - 1, 1) = '1') AND substr(mask, i + k - 1, 1) = '1' AS aligned, contains(substr(mask, i, k - 1), '1') AS inner_cut
      FROM (SELECT lang, chars, mask, n, k, unnest(range(1, n - k + 2)) AS i FROM masked, (SELECT unnest([2, 3, 4]) AS k) WHERE n >= k)) w
JOIN candidates c ON w.lang = c.lang AND w.v = c.v""",
    "counters": """
SELECT lang, v, count(*) AS sf, count(*) FILTER (WHERE aligned AND NOT inner_cut) AS wf, count(*) FILTER (WHERE aligned) AS f,
       count(DISTINCT lch) AS l_chars, count(DISTINCT rch) AS r_chars, count(*) FILTER (WHERE lch IS NULL) AS l_edge, count(*) FILTER (WHERE rch IS NULL) AS r_edge
FROM occ GROUP BY lang, v""",
    "gold_m0": "SELECT lang, v, sf, wf, wf / sf AS ratio FROM counters",
    "m0": "SELECT lang, v, sf, wf, wf / sf AS ratio FROM t_counters",
    "d0": "SELECT lang, v, l_chars + l_edge AS l_variety, r_chars + r_edge AS r_variety, least(l_chars + l_edge, r_chars + r_edge) AS variety FROM counters",
    "ws": "SELECT lang, string_split(trim(array_to_string(list_transform(range(1, n + 1), lambda i: CASE WHEN conf[i] > 0 THEN substr(chars, i, 1) || ' ' ELSE substr(chars, i, 1) END), '')), ' ') AS ws FROM lists",
    "runs": """
SELECT lang, array_to_string(ws[i:i + r - 1], '') AS v, CASE WHEN i > 1 THEN ws[i - 1] ELSE '#' END AS wl, CASE WHEN i + r <= len(ws) THEN ws[i + r] ELSE '#' END AS wr
FROM (SELECT lang, ws, r, unnest(range(1, len(ws) - r + 2)) AS i FROM ws, (SELECT unnest([1, 2, 3, 4]) AS r) WHERE len(ws) >= r)""",
    "seeds": "SELECT DISTINCT lang, word AS v FROM (SELECT lang, unnest(string_split(gold, ' ')) AS word FROM tests) WHERE (lang, word) IN (SELECT (lang, word) FROM known)",
    "seed_pairs": "SELECT *, sum(t) OVER (PARTITION BY lang, v) AS f FROM (SELECT r.lang, r.v, wl, wr, count(*) AS t FROM runs r JOIN seeds s ON r.lang = s.lang AND r.v = s.v GROUP BY ALL)",
    "ranked_pairs": f"""
SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n_matched DESC, shares DESC, ts DESC, wl, wr) AS frame_id
FROM (SELECT lang, wl, wr, count(*) AS n_matched, sum((t * 1000000) // f) AS shares, sum(t) AS ts FROM seed_pairs WHERE t * {Q.denominator} >= f * {Q.numerator} GROUP BY lang, wl, wr)""",
    "frames": f"SELECT lang, frame_id, wl AS w_l, wr AS w_r, n_matched FROM ranked_pairs WHERE frame_id <= {evidence.FRAMES}",
    "hits": "SELECT r.lang, r.v, wl, wr, count(*) AS t FROM runs r JOIN candidates c ON r.lang = c.lang AND r.v = c.v GROUP BY ALL",
    "aligned": "SELECT lang, v, sum(t)::BIGINT AS f FROM hits GROUP BY lang, v",
    "framed": "SELECT h.lang, h.v, frame_id, t, f FROM hits h JOIN frames x ON h.lang = x.lang AND wl = w_l AND wr = w_r JOIN aligned a ON h.lang = a.lang AND h.v = a.v",
    "d1": f"""
SELECT c.lang, c.v, coalesce(a.f, 0)::BIGINT AS f, coalesce(m.variety, 0)::BIGINT AS variety
FROM candidates c LEFT JOIN aligned a ON c.lang = a.lang AND c.v = a.v
LEFT JOIN (SELECT lang, v, count(*) AS variety FROM framed WHERE t * {Q.denominator} >= f * {Q.numerator} GROUP BY lang, v) m ON c.lang = m.lang AND c.v = m.v""",
    "c0": f"""
SELECT coalesce(m.lang, d.lang) AS lang, coalesce(m.v, d.v) AS v, coalesce(ratio, 0) AS morph, coalesce(variety, 0) AS dist,
       {evidence.MORPH_WEIGHT}::DOUBLE * coalesce(ratio, 0) + {evidence.DIST_WEIGHT}::DOUBLE * coalesce(variety, 0) AS score
FROM m0 m FULL JOIN d1 d ON m.lang = d.lang AND m.v = d.v""",
    "tag_clauses": r"""
SELECT doc_id, sent_no, lang, gold, chars, n, array_to_string(list_transform(string_split(gold, ' '), lambda w: CASE WHEN length(w) = 1 THEN 'S' ELSE 'B' || repeat('M', length(w) - 2) || 'E' END), '') AS tags FROM clauses""",
    "pieces": "SELECT doc_id, sent_no, piece, lang, gold, substr(chars, piece * 512 + 1, 512) AS chars, substr(tags, piece * 512 + 1, 512) AS tags FROM (SELECT *, unnest(range(0, (n - 1) // 512 + 1)) AS piece FROM tag_clauses)",
    "spoiled": """
SELECT doc_id, sent_no FROM (SELECT lang, doc_id, sent_no, unnest(string_split(gold, ' ')) AS word FROM clauses) WHERE (lang, word) IN (SELECT (lang, word) FROM holdout)
UNION SELECT doc_id, sent_no FROM tests""",
    "training": "SELECT lang, chars, tags FROM pieces WHERE (doc_id, sent_no) NOT IN (SELECT (doc_id, sent_no) FROM spoiled)",
    "places": "SELECT lang, '__' || chars || '__' AS padded, tags, unnest(range(1, length(tags) + 1)) AS i FROM training",
    "features": "\nUNION ALL ".join(
        [f"SELECT lang, {t} AS template, {' || '.join(f'substr(padded, i + {2 + o}, 1)' for o in offsets)} AS key, substr(tags, i, 1) AS tag FROM places" for t, offsets in enumerate(tagger.TEMPLATES)]
        + [f"SELECT lang, {tagger.BIGRAM}, CASE WHEN i = 1 THEN '-' ELSE substr(tags, i - 1, 1) END, substr(tags, i, 1) FROM places"]
    ),
    "feature_counts": "SELECT lang, template, key, tag, count(*) AS n FROM features GROUP BY ALL",
    "filled": "SELECT k.lang, k.template, k.key, g.tag, coalesce(c.n, 0) AS n, k.key_n FROM (SELECT lang, template, key, sum(n) AS key_n FROM feature_counts GROUP BY ALL) k CROSS JOIN (SELECT unnest(['B', 'M', 'E', 'S']) AS tag) g LEFT JOIN feature_counts c ON k.lang = c.lang AND k.template = c.template AND k.key = c.key AND g.tag = c.tag",
    "weights": f"""
SELECT f.lang, f.template, f.key, f.tag, CASE WHEN f.template = {tagger.BIGRAM} THEN round({tagger.SCALE} * ln((f.n + 0.5::DOUBLE) / (key_n + 2.0::DOUBLE)))
       ELSE round({tagger.SCALE} * 0.4::DOUBLE * ln((f.n + 0.5::DOUBLE) / (key_n + 2.0::DOUBLE) / ((tag_n + 0.5::DOUBLE) / (total + 2.0::DOUBLE)))) END::BIGINT AS w
FROM filled f JOIN (SELECT lang, tag, sum(n) AS tag_n, sum(sum(n)) OVER (PARTITION BY lang) AS total FROM feature_counts WHERE template = 1 GROUP BY lang, tag) t ON f.lang = t.lang AND f.tag = t.tag""",
    "wide": f"SELECT lang, template, key, {', '.join(f'''max(w) FILTER (WHERE tag = '{t}') AS w{t}''' for t in tagger.TAGS)} FROM weights GROUP BY ALL",
    "numbered": "SELECT row_number() OVER () AS id, doc_id, sent_no, piece, lang, chars, gold, tags, length(chars) AS n, '__' || chars || '__' AS padded FROM pieces",
    "spread": "SELECT id, lang, n, padded, unnest(range(1, n + 1)) AS i FROM numbered",
    "emissions": "SELECT s.id, s.lang, s.n, s.i, "
    + ", ".join(" + ".join(f"coalesce(t{t}.w{g}, 0)" for t in range(tagger.BIGRAM)) + f" AS e{g}" for g in tagger.TAGS)
    + " FROM spread s "
    + " ".join(f"LEFT JOIN wide t{t} ON t{t}.template = {t} AND t{t}.lang = s.lang AND t{t}.key = " + " || ".join(f"substr(padded, i + {2 + o}, 1)" for o in offsets) for t, offsets in enumerate(tagger.TEMPLATES)),
    "steps": f"SELECT a.lang, {', '.join(f'''max(CASE WHEN key = '{x}' THEN w{y} END) AS s_{x}{y}''' for x in tagger.TAGS for y in tagger.TAGS)}, {', '.join(f'''max(CASE WHEN key = '-' THEN w{y} END) AS begin{y}''' for y in tagger.TAGS)} FROM wide a WHERE template = {tagger.BIGRAM} GROUP BY a.lang",
    "forward": "SELECT e.id, e.i, "
    + ", ".join(f"begin{y} + e{y} AS {y}" for y in tagger.TAGS)
    + " FROM emissions e JOIN steps s ON e.lang = s.lang WHERE e.i = 1 UNION ALL SELECT e.id, e.i, "
    + ", ".join("greatest(" + ", ".join(f"f.{x} + s.s_{x}{y}" for x in tagger.TAGS) + f") + e.e{y}" for y in tagger.TAGS)
    + " FROM forward f JOIN emissions e ON e.id = f.id AND e.i = f.i + 1 JOIN steps s ON e.lang = s.lang",
    "backward": "SELECT e.id, e.i, e.n, "
    + ", ".join(f"0::BIGINT AS {y}" for y in tagger.TAGS)
    + " FROM emissions e WHERE e.i = e.n UNION ALL SELECT b.id, b.i - 1, b.n, "
    + ", ".join("greatest(" + ", ".join(f"s.s_{x}{y} + e.e{y} + b.{y}" for y in tagger.TAGS) + ")" for x in tagger.TAGS)
    + " FROM backward b JOIN emissions e ON e.id = b.id AND e.i = b.i JOIN steps s ON e.lang = s.lang WHERE b.i > 1",
    "conf": "SELECT f.id, f.i, greatest(f.E + b.E, f.S + b.S) - greatest(f.B + b.B, f.M + b.M) AS conf FROM forward f JOIN backward b ON f.id = b.id AND f.i = b.i",
    "lists": "SELECT p.id, doc_id, sent_no, piece, lang, chars, tags, n, list(conf ORDER BY i) AS conf FROM numbered p JOIN conf c ON p.id = c.id GROUP BY ALL",
    "t_occ": f"""
SELECT w.lang, w.v, out, inn FROM (
  SELECT lang, substr(chars, i, k) AS v, least(CASE WHEN i = 1 THEN {1 << 40} ELSE conf[i - 1] END, CASE WHEN i + k - 1 = n THEN {1 << 40} ELSE conf[i + k - 1] END) AS out,
         CASE k WHEN 2 THEN conf[i] WHEN 3 THEN greatest(conf[i], conf[i + 1]) ELSE greatest(conf[i], conf[i + 1], conf[i + 2]) END AS inn
  FROM (SELECT lang, chars, conf, n, k, unnest(range(1, n - k + 2)) AS i FROM lists, (SELECT unnest([2, 3, 4]) AS k) WHERE n >= k)) w
JOIN candidates c ON w.lang = c.lang AND w.v = c.v""",
    "t_counters": "SELECT lang, v, count(*) AS sf, count(*) FILTER (WHERE out > 0 AND inn < 0) AS wf, count(*) FILTER (WHERE out > 0) AS f, "
    + ", ".join(f"count(*) FILTER (WHERE out > inn AND greatest(-out, inn) <= {th}) AS gwf_{th}" for th in (0, 50, 100, 200, 400))
    + " FROM t_occ GROUP BY lang, v",
}
HASH = "('0x' || substr(md5(doc_id::VARCHAR), 1, 8))::BIGINT"
_CUT = "CASE tier " + " ".join(f"WHEN '{t}' THEN {max(1, n)}" for t, n in evidence.TIER_FREQUENCY.items()) + " END"


def _by_tier(text: str, *names: str) -> str:
    """A select over tables without tiers as one over their namesakes with them."""
    for n in names:
        text = re.sub(rf"\b(FROM|JOIN) {n}\b", rf"\1 {n}_z", text)
    return text


TABLES |= {
    "tiers": f"SELECT doc_id, tier FROM documents JOIN (VALUES ('SMALL', 100), ('MIDDLE', 10), ('LARGE', 1)) m(tier, m) ON {HASH} % m = 0",
    "d0_z": """
SELECT tier, lang, v, least(count(DISTINCT lch) + count(*) FILTER (WHERE lch IS NULL), count(DISTINCT rch) + count(*) FILTER (WHERE rch IS NULL)) AS variety
FROM (SELECT tier, w.lang, w.v, lch, rch FROM (SELECT tier, lang, substr(chars, i, k) AS v, CASE WHEN i > 1 THEN substr(chars, i - 1, 1) END AS lch, CASE WHEN i + k - 1 < n THEN substr(chars, i + k, 1) END AS rch
      FROM (SELECT tier, lang, chars, n, k, unnest(range(1, n - k + 2)) AS i FROM clauses JOIN tiers USING (doc_id), (SELECT unnest([2, 3, 4]) AS k) WHERE n >= k)) w
      JOIN candidates c ON w.lang = c.lang AND w.v = c.v) GROUP BY tier, lang, v""",
    "t_occ_z": TABLES["t_occ"].replace("SELECT w.lang", "SELECT tier, w.lang").replace("SELECT lang,", "SELECT tier, lang,").replace("FROM lists,", "FROM lists JOIN tiers USING (doc_id),"),
    "t_counters_z": TABLES["t_counters"].replace("SELECT lang", "SELECT tier, lang").replace("FROM t_occ GROUP BY", "FROM t_occ_z GROUP BY tier,"),
    "ws_z": TABLES["ws"].replace("SELECT lang", "SELECT tier, lang").replace("FROM lists", "FROM lists JOIN tiers USING (doc_id)"),
    "runs_z": _by_tier(TABLES["runs"].replace("SELECT lang", "SELECT tier, lang"), "ws"),
    "seed_pairs_z": "SELECT *, sum(t) OVER (PARTITION BY tier, lang, v) AS f FROM (SELECT tier, r.lang, r.v, wl, wr, count(*) AS t FROM runs_z r JOIN seeds s ON r.lang = s.lang AND r.v = s.v GROUP BY ALL)",
    "ranked_pairs_z": _by_tier(TABLES["ranked_pairs"], "seed_pairs").replace("SELECT lang", "SELECT tier, lang").replace("PARTITION BY lang", "PARTITION BY tier, lang").replace("GROUP BY lang", "GROUP BY tier, lang"),
    "frames_z": _by_tier(TABLES["frames"], "ranked_pairs").replace("SELECT lang", "SELECT tier, lang"),
    "hits_z": "SELECT tier, r.lang, r.v, wl, wr, count(*) AS t FROM runs_z r JOIN candidates c ON r.lang = c.lang AND r.v = c.v GROUP BY ALL",
    "aligned_z": "SELECT tier, lang, v, sum(t)::BIGINT AS f FROM hits_z GROUP BY tier, lang, v",
    "d1_z": f"""
SELECT z.tier, c.lang, c.v, coalesce(m.variety, 0)::BIGINT AS variety FROM candidates c CROSS JOIN (SELECT unnest(['SMALL', 'MIDDLE', 'LARGE']) AS tier) z
LEFT JOIN (SELECT h.tier, h.lang, h.v, count(*) AS variety FROM hits_z h JOIN frames_z x ON h.tier = x.tier AND h.lang = x.lang AND wl = w_l AND wr = w_r JOIN aligned_z a ON h.tier = a.tier AND h.lang = a.lang AND h.v = a.v
           WHERE t * {Q.denominator} >= f * {Q.numerator} GROUP BY h.tier, h.lang, h.v) m ON z.tier = m.tier AND c.lang = m.lang AND c.v = m.v""",
    "ratios_z": f"SELECT tier, lang, v, wf / sf AS m0, gwf_{evidence.COST * tagger.SCALE} / sf AS m1 FROM t_counters_z WHERE sf >= {_CUT}",
    "scores_z": f"""
SELECT 'm0' AS method, tier, lang, v, m0 AS score FROM ratios_z UNION ALL SELECT 'm1', tier, lang, v, m1 FROM ratios_z UNION ALL SELECT 'd0', tier, lang, v, variety FROM d0_z UNION ALL SELECT 'd1', tier, lang, v, variety FROM d1_z
UNION ALL SELECT x.method, d.tier, d.lang, d.v, {evidence.MORPH_WEIGHT}::DOUBLE * coalesce(CASE x.method WHEN 'c0' THEN m0 ELSE m1 END, 0) + {evidence.DIST_WEIGHT}::DOUBLE * variety
FROM d1_z d CROSS JOIN (SELECT unnest(['c0', 'c1']) AS method) x LEFT JOIN ratios_z r ON d.tier = r.tier AND d.lang = r.lang AND d.v = r.v""",
    "points_z": """
SELECT method, tier, lang, threshold, hit, round(hit / retrieved, 6) AS precision, round(hit / total, 6) AS recall
FROM (SELECT method, tier, lang, threshold, sum(n) OVER w AS retrieved, sum(h) OVER w AS hit
      FROM (SELECT method, tier, s.lang, round(score, 6) AS threshold, count(*) AS n, count(u.v) AS h FROM scores_z s LEFT JOIN truth u ON s.lang = u.lang AND s.v = u.v GROUP BY ALL)
      WINDOW w AS (PARTITION BY method, tier, lang ORDER BY threshold DESC ROWS UNBOUNDED PRECEDING)) JOIN (SELECT lang, count(*) AS total FROM truth GROUP BY lang) USING (lang)""",
}

#: The frame methods and their blend once more with the blanks as words.
GOLD = ("runs", "seed_pairs", "ranked_pairs", "frames", "hits", "aligned", "framed", "d1", "c0")
TABLES["gold_ws"] = "SELECT lang, string_split(gold, ' ') AS ws FROM clauses"


def gold(text: str) -> str:
    """The same select over the blanks instead of the tagger's words."""
    return re.sub(r"\b(FROM|JOIN) (" + "|".join((*GOLD, "ws", "m0")) + r")\b", r"\1 gold_\2", text)


TABLES |= {f"gold_{n}": gold(TABLES[n]) for n in GOLD}
RECURSIVE = {"forward", "backward"}
#: Read more than once and not small to compute.
KEPT = {"clauses", "masked", "words", "tests", "candidates", "counters", "runs", "frames", "hits", "pieces", "feature_counts", "wide", "emissions", "steps", "conf", "lists", "holdout", "known", "seed_pairs", "numbered", "framed", "d1", "m0", "ws", "t_counters", "tiers", "t_counters_z", "ws_z", "runs_z", "seed_pairs_z", "frames_z", "hits_z", "d1_z", "ratios_z", "gold_runs", "gold_frames", "gold_hits", "gold_seed_pairs", "gold_framed", "gold_d1", "gold_m0"}


def twin(select: str) -> str:
    """``select`` with the common tables that it reads, directly or not, before it."""
    needed: list[str] = []
    seen: set[str] = set()

    def visit(text: str) -> None:
        for name in re.findall(r"\b(?:FROM|JOIN)\s+(\w+)\b", text):
            if name in TABLES and name not in seen:
                seen.add(name)
                visit(TABLES[name])
                needed.append(name)

    visit(select)
    if not needed:
        return select
    parts = ", ".join(f"{n} AS {'MATERIALIZED ' if n in KEPT and n not in RECURSIVE else ''}({TABLES[n]})" for n in needed)
    return f"WITH RECURSIVE {parts}\n{select}"


def pr(scores: str, method: str, truth: str = "truth") -> str:
    """The curve of ``scores(lang, v, score)``."""
    return twin(f"""
SELECT '{method}' AS method, t.lang, threshold, retrieved::BIGINT AS retrieved, hit::BIGINT AS hit, round(hit / retrieved, 6) AS precision, round(hit / total, 6) AS recall
FROM (SELECT lang, threshold, sum(n) OVER w AS retrieved, sum(h) OVER w AS hit
      FROM (SELECT s.lang, round(score, 6) AS threshold, count(*) AS n, count(u.v) AS h FROM ({scores}) s LEFT JOIN ({truth if ' ' in truth else f'SELECT * FROM {truth}'}) u ON s.lang = u.lang AND s.v = u.v WHERE score IS NOT NULL GROUP BY ALL)
      WINDOW w AS (PARTITION BY lang ORDER BY threshold DESC ROWS UNBOUNDED PRECEDING)) t
JOIN (SELECT lang, count(*) AS total FROM ({truth if ' ' in truth else f'SELECT * FROM {truth}'}) GROUP BY lang) n ON t.lang = n.lang""")
