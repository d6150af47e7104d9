"""Operators on whole documents: decontamination, shards, surrogates, the pipeline."""

import itertools
import random
import re

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from test_texts import plain_groups
from wordmine.llm import kd_shards, registry, repetition, surrogates, templates

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, shard string, size string, slot string, surrogates string"
SF = "/root/testdata/sf0.001"


def frame(spark, texts, ids=None):
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", f"s{k % 3}", None, "x", "y", "z", "w") for k, (i, t) in enumerate(zip(ids, texts))], SCHEMA).repartition(2)


QUESTION = "A farmer called Anna sold 12 apples for 3 dollars each and Anna gave 5 apples to her neighbour Bert before noon. How many apples does Anna have left now?"
OTHER = QUESTION.replace("Anna", "Maria").replace("Bert", "Karl").replace("12", "48").replace(" 3 ", " 7 ").replace(" 5 ", " 9 ")
MIXED = OTHER.replace("Maria gave", "Karl gave").replace("neighbour Karl", "neighbour Karl")
FILLER = "Quite another text goes on here about the weather and the sea and the long road home that nobody took in those days of rain."


def test_templates_find_exact_and_reparameterised_items(spark):
    items = spark.createDataFrame([(7, QUESTION, 1), (8, "Too short to match", 1), (9, None, 1), (None, QUESTION, 1), (10, "", 1)], "item_id long, text string, extra int")
    texts = [f"{FILLER} {QUESTION} {FILLER}", f"{FILLER} {OTHER}", f"{FILLER} {MIXED}", FILLER, None, "", " ", QUESTION.replace(" ", "\n  "), QUESTION.upper(), f"{QUESTION} {QUESTION}", "word " * 3000 + OTHER]
    docs = frame(spark, texts)
    found = {r.doc_id: r for r in templates.report(docs, items).collect()}
    assert set(found) >= {0, 1, 7, 9, 10} and not set(found) & {3, 4, 5, 6}
    assert all(r.item_id == 7 for r in found.values())
    assert found[0].exact and found[7].exact and found[9].exact and not found[1].exact and not found[10].exact
    assert found[0].coverage == 1.0 or found[0].n_matched >= 6
    left = templates.without_leaks(docs, items)
    assert left.columns == docs.columns
    assert {r.doc_id for r in left.collect()} == set(range(len(texts))) - set(found)
    assert templates.report(docs.where("false"), items).count() == 0
    assert templates.report(docs, items.where("false")).count() == 0
    assert templates.without_leaks(docs, items.where("false")).count() == len(texts)
    twice = docs.union(docs)
    assert templates.without_leaks(twice, items).count() == 2 * (len(texts) - len(found))


def test_slots_that_disagree_are_no_match(spark):
    items = spark.createDataFrame([(1, "the price of Gold rose while Gold fell and the price of Iron stayed while all of Gold went")], "item_id long, text string")
    same = "the price of Tin rose while Tin fell and the price of Lead stayed while all of Tin went"
    not_same = "the price of Tin rose while Zinc fell and the price of Lead stayed while all of Brass went"
    found = templates.report(frame(spark, [same, not_same]), items).collect()
    assert [r.doc_id for r in found] == [0]


def test_templates_find_copies_of_items_that_are_mostly_slots(spark):
    short = ["What is 37 times 24?", "Compute 12 + 35 - 7 * 4"]
    items = spark.createDataFrame([(1, short[0]), (2, short[1]), (3, QUESTION)], "item_id long, text string")
    texts = [f"{FILLER} {short[0]}", f"{FILLER} {short[1].upper()} {FILLER}", QUESTION.upper(), f"{FILLER} {QUESTION.title()}", FILLER, "What is 38 times 24?"]
    found = {(r.doc_id, r.item_id) for r in templates.report(frame(spark, texts), items).collect()}
    assert found == {(0, 1), (1, 2), (2, 3), (3, 3)}


def test_one_changed_value_does_not_hide_a_long_passage(spark):
    words = [f"word{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(60)]
    item = " ".join([*words[:10], "5", *words[10:50], "5", *words[50:]])
    one = " ".join([*words[:10], "5", *words[10:50], "8", *words[50:]])
    items = spark.createDataFrame([(1, item)], "item_id long, text string")
    found = {r.doc_id: r for r in templates.report(frame(spark, [item, one, FILLER]), items).collect()}
    assert set(found) == {0, 1} and found[0].exact and found[0].coverage == 1.0 and found[1].n_matched >= 6


def test_runs_of_windows_are_consistent():
    swap = [[("5", "7")], [("5", "7"), ("6", "9")], [("6", "7")], [("6", "7")], [], [("1", "1")]]
    assert list(templates.consistent_runs(swap)) == [(0, 2), (2, 6)]
    assert list(templates.own_runs(swap)) == [(4, 6)]


def plain_matches(docs, items):
    """Items of which a document has 13 words in a row, letters alone compared; slots aside, what templates find at least."""
    tokens = lambda t: re.findall(r"[^\W\d_]+", (t or "").lower())
    out = set()
    for i, t in items:
        w = tokens(t)
        grams = {tuple(w[k : k + 15]) for k in range(len(w) - 14)}
        out |= {(d, i) for d, text in docs for v in [tokens(text)] if grams & {tuple(v[k : k + 15]) for k in range(len(v) - 14)}}
    return out


def test_templates_find_all_passages_of_the_tables(spark):
    docs, items = registry.table(spark, SF, "documents"), registry.table(spark, SF, "benchmark")
    found = {(r.doc_id, r.item_id) for r in registry.op5_template_decontamination(spark, SF).collect()}
    assert found >= plain_matches(docs.select("doc_id", "text").collect(), items.select("item_id", "text").collect())


def plain_template(text):
    """Tokens as they stand in a template, in lower case, and whether each is a slot, by a plain reading of the text."""
    upper, units = set("ABCDEFGHIJKLMNOPQRSTUVWXYZ") | {chr(c) for c in range(0xC0, 0xDF) if c != 0xD7}, set(templates.UNITS)
    low = lambda t: "".join(chr(ord(c) + 32) if c in upper else c for c in t)
    out, end, first = [], 0, True
    for m in re.finditer(r"[0-9](?:[0-9]|[.,](?=[0-9]))*|[A-Za-z\x80-\U0010ffff]+", text or ""):
        gap = text[end : m.start()]
        begins = first or bool(re.search("[.!?:;]", gap))
        kind = "word"
        if m[0][0].isdigit() and m[0][0].isascii():
            kind = "number"
        elif out and out[-1][2] == "number" and len(gap) <= 1 and low(m[0]) in units:
            kind = "unit"
        elif m[0][0] in upper and not begins:
            kind = "name"
        out.append((low(m[0]) if kind == "word" else f"<{kind}>", low(m[0]), kind))
        end, first = m.end(), False
    return out


def plain_leaks(docs, items):
    """All documents with all items, window by window along each diagonal."""
    found = set()
    for item, text in items:
        t = plain_template(text)
        size = min(templates.WINDOW, len(t))
        if not size:
            continue
        views = lambda toks, i: (tuple(x[0] for x in toks[i : i + size]), tuple(x[1] for x in toks[i : i + size]), [x[1] for x in toks[i : i + size] if x[2] != "word"], sum(x[2] == "word" for x in toks[i : i + size]))
        own = [views(t, i) for i in range(len(t) - size + 1)]
        n_templates = sum(v[3] >= min(templates.LITERALS, size) for v in own)
        by_template, by_plain = {}, {}
        for i, v in enumerate(own):
            if v[3] >= min(templates.LITERALS, size):
                by_template.setdefault(v[0], []).append(i)
            by_plain.setdefault(v[1], []).append(i)
        for doc, toks in docs:
            diagonals = {}
            for j in range(len(toks) - size + 1):
                v = views(toks, j)
                for i in by_template.get(v[0], []) if v[3] >= min(templates.LITERALS, size) else []:
                    diagonals.setdefault(j - i, []).append((i, list(zip(own[i][2], v[2]))))
                for i in by_plain.get(v[1], []):
                    diagonals.setdefault(j - i, []).append((i, None))
            if any(templates.judge(met, len(own), n_templates)[0] for met in diagonals.values()):
                found.add((doc, item))
    return found


def test_leaks_are_those_of_a_plain_search(spark):
    """Both ways: every leak of a search over all pairs is found, and no other."""
    items = [(r.item_id, r.text) for r in registry.table(spark, SF, "benchmark").collect()] + [(1000, QUESTION), (1001, "What is 37 times 24?")]
    docs = registry.table(spark, SF, "documents").select("doc_id", "text").collect()
    rows = [(r.doc_id, r.text) for r in docs] + [(10**6 + k, t) for k, t in enumerate([OTHER, MIXED, QUESTION.upper(), "What is 37 times 24? So", "What is 38 times 24?", f"Der Mann und die Frau. {OTHER} Ende"])]
    frame_ = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    found = {(r.doc_id, r.item_id) for r in templates.report(frame_, spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert found == plain_leaks([(d, plain_template(t)) for d, t in rows], items)


def test_shards_are_even_and_gapless(spark):
    docs = registry.table(spark, "/root/testdata/sf0.01", "documents")
    rows = registry.op7_kd_tree_shards(spark, "/root/testdata/sf0.01").collect()
    want = {r.doc_id: (r.size, r.crc) for r in docs.select("doc_id", (F.octet_length("text") + 1).alias("size"), F.crc32(F.col("text").cast("binary")).alias("crc")).collect()}
    assert {r.doc_id: (r.size, r.text_crc32) for r in rows} == want
    shards = {}
    for r in rows:
        shards.setdefault(r.shard, []).append(r)
    assert sorted(shards) == list(range(16)) and all(r.law == "bytes" and r.grown_shard is None for r in rows)
    total, largest = sum(r.size for r in rows), max(r.size for r in rows)
    for own in shards.values():
        assert sorted(r.slot for r in own) == list(range(len(own)))
        assert abs(sum(r.size for r in own) - total / 16) <= max(2 * largest, 0.05 * total / 16)
    groups = {}
    for r in rows:
        groups.setdefault(r.text_crc32, set()).add(r.shard)
    assert sum(len(g) > 1 for g in groups.values()) <= 15


@pytest.mark.parametrize("shards", [16, 7, 90])
def test_every_cut_is_a_weighted_median(spark, shards, monkeypatch):
    """Each cell of the tree against its sorted rows: the widest dimension, all lower rows on one side, and bytes as near as a row or a small group allows."""
    monkeypatch.setattr(kd_shards, "WRITE_LEVELS", 2)
    r = random.Random(shards)
    rows = [(r.choice((1, 5, 40, 400)) + r.randrange(9), r.getrandbits(61), r.choice((3, 3, 3, 900, 70_000)), r.randrange(5000)) for _ in range(4000)]
    meta = spark.createDataFrame(rows, "size long, tie long, a long, b long")
    levels = kd_shards.build(meta, ["a", "b"], shards)
    span = [max(x[2 + i] for x in rows) - min(x[2 + i] for x in rows) for i in (0, 1)]
    cells = {0: rows}
    for level in levels:
        for c in level:
            own = cells.pop(c.first)
            spans = [(max(x[2 + i] for x in own) - min(x[2 + i] for x in own)) / span[i] for i in (0, 1)]
            assert c.dim == spans.index(max(spans))
            high = [x for x in own if (x[2 + c.dim], x[1]) >= (c.value, c.tie)]
            low = [x for x in own if (x[2 + c.dim], x[1]) < (c.value, c.tie)]
            total = sum(x[0] for x in own)
            assert abs(sum(x[0] for x in low) - total * c.left / c.shards) <= max(409, kd_shards.GROUP * total)
            cells[c.first], cells[c.first + c.left] = low, high
    assert sorted(cells) == list(range(shards))
    found = kd_shards.place(meta, levels, ["a", "b"]).groupBy("node").agg(F.sum("size").alias("n")).collect()
    assert {x.node: x.n for x in found} == {k: sum(x[0] for x in v) for k, v in cells.items()}


def test_shards_of_odd_tables(spark):
    assert kd_shards.assign(frame(spark, []), shards=16).count() == 0
    texts = ["same"] * 500 + [None, ""] + [f"t{i}" * (i % 7) for i in range(100)]
    rows = kd_shards.assign(frame(spark, texts), shards=4, rows_per_run=20).collect()
    sizes = [sum(r.size for r in rows if r.shard == s) for s in range(4)]
    assert len(rows) == len(texts) and max(sizes) < 1.2 * min(sizes)  # equal texts are told apart by their ids
    assert all(sorted(r.slot for r in rows if r.shard == s) == list(range(sum(r.shard == s for r in rows))) for s in range(4))
    rows = kd_shards.assign(frame(spark, ["x"] * 40, [5] * 40), shards=4).collect()  # rows equal in every respect share a shard
    assert sorted(r.slot for r in rows) == list(range(40)) and len({r.shard for r in rows}) == 1
    assert len({r.shard for r in kd_shards.assign(frame(spark, [f"t{i}" for i in range(90)]), target_bytes=60).collect()}) >= 4
    own = kd_shards.assign(frame(spark, ["a"] * 30), shards=3, dims={"dim_source": kd_shards.code("source")}).collect()
    assert len({r.shard for r in own}) == 3


def test_written_shards_hold_all_columns(spark, tmp_path):
    docs = frame(spark, [f"text number {i} " * (i % 5 + 1) for i in range(60)]).withColumn("tie", F.lit(1)).withColumn("node", F.lit(2))
    kd_shards.write_shards(docs, f"{tmp_path}/out", shards=4)
    back = spark.read.parquet(f"{tmp_path}/out")
    assert back.count() == 60 and {r.shard for r in back.select("shard").distinct().collect()} == {0, 1, 2, 3}


PRIVATE = [
    "Mail anna.b-1@mail.example.com or ANNA.B-1@mail.example.com, call +1 (663) 555-6869 or 663-555-6869.",
    "Card 4111 1111 1111 1111, also 4111111111111111; SSN 123-45-6789; IP 10.0.0.1 and 192.168.100.200.",
    'token = "1eb9c654e721b4f812088970e66a6345cee33dd6" iban DE89 3704 0044 0532 0130 00.',
    "Mr. John Smith met Mary Jones. Later Mr. Smith and Mrs. Jones left. MR is no title. Иван Петров и Анна Иванова.",
    None,
    "",
    "nothing here but version 1.2.3 and the year 2024, 12 o'clock",
    "a" * 50_000 + " 1" * 5_000 + " x@y " + "@" * 2_000,
    "Again anna.b-1@mail.example.com at 10.0.0.1.",
]


def test_surrogates_keep_type_format_and_coreference(spark):
    docs = frame(spark, PRIVATE)
    found = {r.doc_id: r for r in surrogates.replace_private(docs, "k").collect()}
    assert len(found) == len(PRIVATE)
    assert found[4].text is None and found[5].text == "" and found[6].text == PRIVATE[6] and found[7].text == PRIVATE[7]
    text = {i: r.text for i, r in found.items()}
    for value in ("anna.b-1@", "555-6869", "4111 1111", "123-45-6789", "10.0.0.1 ", "192.168.100.200", "1eb9c654", "3704 0044", "Smith", "Jones", "Петров", "Иванова"):
        assert not any(value in (t or "") for t in text.values()), value
    mails = re.findall(r"[\w.-]+@[\w.-]+\w", text[0])
    assert len(mails) == 2 and mails[0].lower() == mails[1].lower() and mails[0].endswith(".com") and mails[1] != mails[0]
    assert mails[0] in text[8] and re.search(r"\+1 \(\d{3}\) \d{3}-\d{4} or \d{3}-\d{3}-\d{4}\.", text[0])
    cards = re.findall(r"\d{4} \d{4} \d{4} \d{4}|\d{16}", text[1])
    luhn = lambda s: sum(int(c) if k % 2 == 0 else sum(divmod(2 * int(c), 10)) for k, c in enumerate(reversed(s))) % 10
    assert len(cards) == 2 and all(c.startswith("4") and luhn(c.replace(" ", "")) == 0 for c in cards)
    ips = re.findall(r"\d+\.\d+\.\d+\.\d+", text[1])
    assert len(set(ips)) == 2 and all(0 <= int(x) <= 255 for ip in ips for x in ip.split(".")) and ips[0] in text[8]
    assert re.fullmatch(r'token = "[0-9a-f]{40}" iban DE\d\d \d{4} \d{4} \d{4} \d{4} \d\d\.', text[2])
    m = re.fullmatch(r"Mr\. (\w+) (\w+) met (\w+) (\w+)\. Later Mr\. (\w+) and Mrs\. (\w+) left\. MR is no title\. (\w+) (\w+) и (\w+) (\w+)\.", text[3])
    assert m and m[2] == m[5] and m[4] == m[6] and m[2] != m[4] and all(re.fullmatch(r"[А-Я][а-я]+", m[k]) for k in (7, 8, 9, 10))
    assert re.search("(en|or|us|in|as|ard)$", m[1]) and re.search("(a|ia|ina|elle|ette|ine)$", m[3])
    again = {r.doc_id: r.text for r in surrogates.replace_private(docs.repartition(5), "k").collect()}
    assert again == text
    assert {r.text for r in surrogates.replace_private(docs, "other").collect()} != set(text.values())
    assert surrogates.replace_private(docs.where("false"), "k").count() == 0
    assert [c for c in docs.columns if c != "surrogates"] == surrogates.replace_private(docs, "k").columns[: len(docs.columns) - 1]


#: Values, each alone in its text, of every alternative of every pattern with as few hints as it allows.
ALONE = {
    "email": ["a@b.c"], "secret": ["abcdef" * 6, "ABCDEF" * 6], "iban": ["DE89 ABCD EFGH IJKL", "DE89ABCDEFGHIJKLMN"], "ip": ["1.2.3.4"], "ssn": ["123-45-6789"],
    "phone": ["+45 12 34 56 78", "+45-12-34-56-78", "+4512345678", "(12) 345-6789", "123-456-7890"], "card": ["4111 1111 1111 1111", "3411-111111-11111"], "person": ["Mr. Xu", "Mary Xu", "Доктор Ли", "Анна Ли"],
}


def test_no_entity_escapes_the_hint(spark):
    assert set(ALONE) == set(surrogates.PATTERNS)
    values = [(k, v) for k, some in ALONE.items() for v in some]
    docs = frame(spark, [f"so {v} it" for _, v in values])
    both = docs.select("doc_id", *[F.col("text").rlike(surrogates.PATTERNS[k]).alias(k) for k in surrogates.PATTERNS], F.col("text").rlike(surrogates.HINT).alias("hint"))
    assert all(r[values[r.doc_id][0]] and r.hint for r in both.collect())
    found = {r.doc_id: r.text for r in surrogates.replace_private(docs, "k").collect()}
    assert not [v for i, (_, v) in enumerate(values) if v in found[i]]


@pytest.mark.parametrize("radix", [[10, 10, 10], [26, 1, 10, 1], [16, 1, 16], [1, 7, 1], [256, 3]])
def test_permutations_are_one_to_one_without_fixed_points(spark, radix):
    rows = [list(x) for x in itertools.product(*map(range, radix))]
    frame = spark.createDataFrame([(x, radix) for x in rows], "x array<int>, r array<int>")
    both = frame.select("x", surrogates.permuted(F.col("x"), F.col("r"), "k", F.lit("s")).alias("y")).collect()
    made = {tuple(r.y) for r in both}
    assert made == set(map(tuple, rows)) and not any(r.x == r.y for r in both)
    other = frame.select(surrogates.permuted(F.col("x"), F.col("r"), "other", F.lit("s")).alias("y")).collect()
    assert len(rows) < 100 or [r.y for r in other] != [r.y for r in both]


def test_all_values_of_a_format_have_their_own_surrogates(spark):
    values = [f"{a:03d}-{b:02d}-1234" for a in range(0, 1000, 9) for b in range(0, 100, 7)] + [f"663-555-{i:04d}" for i in range(0, 10000, 13)] + [f"10.{i}.0.{j}" for i in range(40) for j in range(40)]
    found = {r.doc_id: r.text for r in surrogates.replace_private(frame(spark, [f"see {v} there" for v in values]), "k").collect()}
    shape = lambda v: re.sub(r"\d", "9", v) if "-" in v else "ip"
    assert len(set(found.values())) == len(values)
    assert all(found[i] != f"see {v} there" and shape(found[i][4:-6]) == shape(v) for i, v in enumerate(values))


@pytest.mark.parametrize("literal_rows", [1000, 0])
def test_colliding_names_are_drawn_again(spark, monkeypatch, literal_rows):
    few = {"onset": ["b"], "vowel": ["a", "e"], "male": ["en"], "female": ["ia"], "family": ["er"]}
    monkeypatch.setattr(surrogates, "LATIN", few)
    names = ["".join(chr(97 + (i // 26**k) % 26) for k in range(4)).title() for i in range(0, 40_000, 1_300)] + ["Babaer", "Bebeer"]
    texts = [f"then Mr. {n} came" for n in names] + [f"and later Herr {names[3]}", "A Dr. Quix Babaer and Frau Quix Babaer, Herr Quix Oldman? Frau Uma Babaer"]
    found = surrogates.replace_private(frame(spark, texts), "k", literal_rows=literal_rows).orderBy("doc_id").collect()
    made = [r.text[9:-5] for r in found[: len(names)]]
    assert len(set(made)) == len(names) and not set(made) & set(names)
    assert found[len(names)].text == f"and later Herr {made[3]}"
    m = re.fullmatch(r"A Dr\. (\w+) (\w+) and Frau (\w+) (\w+), Herr (\w+) (\w+)\? Frau (\w+) (\w+)", found[-1].text)
    assert m and m[1] == m[3] == m[5] and m[2] == m[4] == m[8] == made[-2] and m[6] != m[2] and m[7].endswith("ia")


def test_titles_of_other_documents_tell_the_gender(spark):
    found = {r.doc_id: r.text for r in surrogates.replace_private(frame(spark, ["Dr. Kim Alder", "Frau Kim Alder", "Prof. Robin Alder"]), "k").collect()}
    one, two, three = (found[i].split()[1] for i in range(3))
    assert one == two and re.search("(a|ia|ina|elle|ette|ine)$", one) and re.search("(en|or|us|in|as|ard)$", three)


def test_all_else_stays_byte_for_byte(spark):
    docs = frame(spark, ["Mr.\u00a0John Smith,\u00a0then", "so Frau\u00a0Anna\u00a0Berg \u00a0 x", "DEAD" * 10]).withColumnRenamed("doc_id", "key").select("lang", "text", "key")
    found = {r.key: r.text for r in surrogates.replace_private(docs, "k").collect()}
    assert re.fullmatch("Mr\\.\u00a0\\w+ \\w+,\u00a0then", found[0]) and re.fullmatch("so Frau\u00a0\\w+\u00a0\\w+ \u00a0 x", found[1])
    assert re.fullmatch("[0-9A-F]{40}", found[2]) and found[2] != "DEAD" * 10


def test_surrogates_of_a_whole_table_keep_all_promises(spark):
    """Against a plain reading of each text: the same entities, in place, one surrogate a value and one value a surrogate."""
    import regex

    docs = registry.table(spark, SF, "documents")
    old = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    plain = regex.compile(surrogates.ANY.replace(r"\p{IsCyrillic}", r"\p{Cyrillic}"))
    kinds = {k: regex.compile(p) for k, p in surrogates.PATTERNS.items()}
    to, back, seen = {}, {}, 0
    for r in registry.op9_surrogates(spark, SF).collect():
        text = old[r.doc_id] or ""
        spots = list(plain.finditer(text))
        assert r.n_entities == len(spots) == len(r.surrogates or [])
        new, at = "", 0
        for m, made in zip(spots, r.surrogates or []):
            new += text[at : m.start()] + made
            at = m.end()
            kind = next(k for k, p in kinds.items() if p.fullmatch(m[0]))
            seen += 1
            assert kind == "person" or re.sub(r"[A-Za-z0-9]+" if kind in ("ip", "email", "secret") else r"[A-Za-z0-9]", "x", made) == re.sub(r"[A-Za-z0-9]+" if kind in ("ip", "email", "secret") else r"[A-Za-z0-9]", "x", m[0])
            if kind != "person":
                value = ".".join(str(int(x)) for x in m[0].split(".")) if kind == "ip" else m[0].lower()
                assert to.setdefault((kind, value), made.lower()) == made.lower() != value
                assert back.setdefault((kind, made.lower()), value) == value
            else:
                for a, b in zip(reversed(m[0].split()), reversed(made.split())):
                    assert (a == b) == bool(regex.fullmatch(rf"(?:{surrogates._TITLE})\.?", a))
        assert new + text[at:] == (r.text or "")
    assert seen > 10


def test_pipeline_stages_follow_the_operators(spark):
    docs = registry.table(spark, SF, "documents")
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = stage(spark, before, SF).cache()
        ids, old = {r.doc_id for r in docs.select("doc_id").collect()}, {r.doc_id for r in before.select("doc_id").collect()}
        assert ids <= old
        if name == "quality_rules":
            assert ids == {r.doc_id for r in repetition.repetition(before).where("kept").select("doc_id").collect()}
        elif name == "near_dedup":
            rows = sorted(before.select("doc_id", "text").collect())
            groups = plain_groups([r.text for r in rows])
            assert ids == {rows[groups.index(g)].doc_id for g in set(groups)}
        elif name == "decontaminate":
            assert ids == old - {r.doc_id for r in templates.report(before, registry.table(spark, SF, "benchmark")).collect()}
        elif name == "private_data":
            assert ids == old
            assert docs.where(F.length("text") != F.col("n_chars")).count() == 0
        else:
            assert ids == old and docs.where("not round_trip").count() == 0
        if name != "token_ids":
            assert docs.columns == columns
    assert corpus_pipeline.run(spark, SF).count() == docs.count()


def test_pipeline_takes_odd_tables(spark):
    odd = frame(spark, [None, "", " ", "one two", FILLER, FILLER, QUESTION + " x@y.example.com"]).select("doc_id", "text", "lang", "source", "n_chars")
    for _, stage in corpus_pipeline.STAGES:
        odd = stage(spark, odd, SF)
    assert odd.count() == 2
    empty = frame(spark, []).select("doc_id", "text", "lang", "source", "n_chars")
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, SF)
    assert empty.count() == 0
