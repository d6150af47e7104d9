"""Private data replaced by keyed surrogates of the same type, gender, script and format, distinct where the originals are.

DataFrame and SQL functions only.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import written

#: Names of another gender or attempt than the usual ones that are put into the plan as literals; beyond it they are joined.
LITERAL_ROWS = 1000
#: Rounds of a permutation, each from a digest of one half; syllables that each attempt at a name adds.
ROUNDS, MORE_SYLLABLES = 3, 2

MALE_TITLES, FEMALE_TITLES, OTHER_TITLES = "Mr Herr Monsieur Señor Don Sir Господин".split(), "Mrs Ms Miss Frau Madame Mademoiselle Señora Señorita Doña Lady Госпожа".split(), "Dr Prof Доктор".split()
MALE_NAMES = "James John Robert Michael William David Richard Thomas Charles Daniel Hans Klaus Jürgen Stefan Pierre Jean Louis Antoine Carlos José Juan Luis Иван Пётр Сергей Дмитрий".split()
FEMALE_NAMES = "Mary Patricia Jennifer Linda Elizabeth Barbara Susan Jessica Sarah Karen Ursula Monika Petra Sabine Marie Claire Sophie Camille María Carmen Ana Lucía Анна Мария Ольга Елена".split()

LATIN = {"onset": "b d f g k l m n p r s t v br dr gr kl pl st tr".split(), "vowel": "a e i o u".split(), "male": "en or us in as ard".split(), "female": "a ia ina elle ette ine".split(), "family": "er son mann et ez ard ley ton".split()}
CYRILLIC = {"onset": "б в г д к л м н п р с т бр гр кл ст".split(), "vowel": "а е и о у".split(), "male": "ан ей ил ор ис".split(), "female": "а ия ина ена ья".split(), "family": "ов ев ин ский енко".split()}

_L = r"[\p{Lu}][\p{L}'’-]+"
_TITLE = "|".join(MALE_TITLES + FEMALE_TITLES + OTHER_TITLES)
_GIVEN = "|".join(MALE_NAMES + FEMALE_NAMES)
#: Types in the order in which they are tried; no quantifier can run back over what another has taken.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+@[A-Za-z0-9-]{1,63}+(?:\.[A-Za-z0-9-]{1,63}+){1,8}+",
    "secret": r"(?<![0-9A-Za-z])(?:[0-9a-f]{32,128}+|[0-9A-F]{32,128}+)(?![0-9A-Za-z])",
    "iban": r"(?<![0-9A-Za-z])[A-Z]{2}\d{2}(?: ?[0-9A-Z]{4}){3,7}+(?: ?[0-9A-Z]{1,3})?(?![0-9A-Za-z])",
    "ip": r"(?<![0-9.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?!\d|\.\d)",
    "ssn": r"(?<![0-9-])\d{3}-\d{2}-\d{4}(?![0-9-])",
    "phone": r"(?<![0-9A-Za-z+])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)[ .-]?|\d{3}[ .-])\d{3}[ .-]\d{4}(?!\d)|(?<![0-9A-Za-z+])\+\d{1,3}(?:[ .-]?\d{2,4}){3,5}(?!\d)",
    "card": r"(?<![0-9A-Za-z])\d{4}(?:[ -]?\d{4}){3}(?:\d{1,3})?(?!\d)|(?<![0-9A-Za-z])3[47]\d{2}[ -]?\d{6}[ -]?\d{5}(?!\d)",
    "person": rf"(?<![\p{{L}}\d])(?:(?:{_TITLE})\.?[  ](?:{_L}[  ])?{_L}|(?:{_GIVEN})[  ]{_L})",
}
ANY = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: A text without any of these has no entity.
HINT = rf"@|\d{{3}}|\d\.\d|\+\d|[A-Z]{{2}}\d{{2}}|[0-9a-fA-F]{{32}}|(?<![\p{{L}}])(?:{_TITLE}|{_GIVEN})(?![\p{{L}}])"


def _whole(pattern: str) -> str:
    return rf"^(?:{pattern})$"


def kind_of(found: Column) -> Column:
    """Type of a matched string: the first pattern that it fits as a whole."""
    return reduce(lambda rest, k: F.when(found.rlike(_whole(PATTERNS[k])), k).otherwise(rest), reversed(PATTERNS), F.lit("person"))


def entities(text: Column) -> Column:
    return F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).otherwise(F.array().cast("array<string>"))


def _digest(key: str, *parts: Column) -> Column:
    return F.sha2(F.concat_ws("\u001f", F.lit(key), *parts), 512)


def _nibble(digest: Column, i: Column) -> Column:
    """The i-th pair of hex digits as a number (0 to 255), round and round."""
    return F.conv(F.substr(digest, F.pmod(i, F.lit(64)) * 2 + 1, F.lit(2)), 16, 10).cast("int")


def _choose(options: list[str], number: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, options)), (F.pmod(number, F.lit(len(options))) + 1).cast("int"))


def _let(value: Column, body) -> Column:
    """``body`` of ``value``, which stands in the plan and is worked out once."""
    return F.get(F.transform(F.array(value), body), 0)


def permuted(numbers: Column, radix: Column, key: str, shape: Column) -> Column:
    """A keyed permutation without fixed points of the lists of whole numbers with these radixes (1: stays as it is).

    Lists of one shape are mapped one-to-one, so surrogates of one format never collide, however many there are. Rounds
    of a network in which a digest of one half shifts the numbers of the other are done, one number is shifted by one,
    and the rounds are undone: what the shift does then depends on all of the list, and nothing maps to itself unless
    all radixes are 1.
    """
    half = F.floor(F.size(radix) / 2).cast("int")
    at = lambda i: F.get(radix, i)

    def shifted(state: Column, number: int, sign: int) -> Column:
        left = number % 2 == 0
        source = F.slice(state, half + 1, F.size(state)) if left else F.slice(state, F.lit(1), half)

        def by(digest: Column) -> Column:
            moved = lambda x, i: F.pmod(x + sign * (_nibble(digest, 2 * i) * 256 + _nibble(digest, 2 * i + 1) + F.shiftright(i, 5)), at(i)).cast("int")
            return F.transform(state, lambda x, i: F.when((i < half) if left else (i >= half), moved(x, i)).otherwise(x))

        return _let(_digest(key, shape, F.lit(str(number)), F.array_join(source.cast("array<string>"), ",")), by)

    def step(state: Column, then) -> Column:
        return _let(state, then)

    def forward(state: Column, number: int) -> Column:
        return back(bumped(state), ROUNDS - 1) if number == ROUNDS else step(shifted(state, number, 1), lambda new: forward(new, number + 1))

    def bumped(state: Column) -> Column:
        last = F.array_max(F.transform(radix, lambda r, i: F.when(r > 1, i).otherwise(-1)))
        return F.transform(state, lambda x, i: F.when(i == last, F.pmod(x + 1, at(i))).otherwise(x).cast("int"))

    def back(state: Column, number: int) -> Column:
        return step(shifted(state, number, -1), lambda new: back(new, number - 1)) if number else shifted(state, 0, -1)

    return step(numbers, lambda state: forward(state, 0))


_LETTERS, _DIGITS, _HEX = "abcdefghijklmnopqrstuvwxyz", "0123456789", "0123456789abcdef"


def _reformat(value: Column, key: str, cls: str, hexadecimal: bool = False, keep: int = 0) -> Column:
    """Each digit and letter after the first ``keep`` characters replaced by another of its kind; all else stays.

    Kinds are digit and letter, of either case, or hex digit. Values of one pattern of kinds are permuted.
    """
    lower = F.lower(value)
    shape = F.translate(lower, _LETTERS + _DIGITS, "x" * 16 if hexadecimal else "x" * 26 + "9" * 10)
    fixed = F.substring(lower, 1, keep) if keep else F.lit("")

    def swap(letters: Column) -> Column:
        free = lambda i: i >= keep
        if hexadecimal:
            radix = F.transform(letters, lambda c, i: F.when(free(i) & (F.instr(F.lit(_HEX), c) > 0), 16).otherwise(1))
            numbers = F.transform(letters, lambda c: F.greatest(F.instr(F.lit(_HEX), c) - 1, F.lit(0)))
            spelled = lambda x: F.substr(F.lit(_HEX), x + 1, F.lit(1))
            new = lambda x, c, r: F.when(r > 1, spelled(x)).otherwise(c)
        else:
            radix = F.transform(letters, lambda c, i: F.when(~free(i), 1).when(c.between("0", "9"), 10).when(c.between("a", "z"), 26).otherwise(1))
            numbers = F.transform(letters, lambda c, i: F.when(c.between("0", "9"), F.ascii(c) - 48).when(c.between("a", "z"), F.ascii(c) - 97).otherwise(0))
            new = lambda x, c, r: F.when(r == 10, F.substr(F.lit(_DIGITS), x + 1, F.lit(1))).when(r == 26, F.substr(F.lit(_LETTERS), x + 1, F.lit(1))).otherwise(c)
        made = _let(radix, lambda r: _let(permuted(numbers, r, key, F.concat_ws("\u001e", F.lit(cls), shape, fixed)), lambda x: F.zip_with(F.arrays_zip(x.alias("x"), r.alias("r")), F.split(value, ""), lambda xr, c: F.struct(new(xr["x"], F.lower(c), xr["r"]).alias("n"), c.alias("c"), xr["r"].alias("r")))))
        shout = (value == F.upper(value)) if hexadecimal else F.lit(False)
        return F.array_join(F.transform(made, lambda m: F.when(m["r"] == 1, m["c"]).when(shout | m["c"].between("A", "Z"), F.upper(m["n"])).otherwise(m["n"])), "")

    return _let(F.split(lower, ""), swap)


def _email(value: Column, key: str) -> Column:
    """The local part and every label of the domain but the last get new letters and digits."""
    tail = F.regexp_extract(value, r"\.[^.]*$", 0)
    return _let(tail, lambda t: F.concat(_reformat(F.substr(value, F.lit(1), F.length(value) - F.length(t)), key, "email"), t))


def _ip(value: Column, key: str) -> Column:
    numbers = F.transform(F.split(value, r"\."), lambda x: x.cast("int"))
    return F.array_join(permuted(numbers, F.array(*[F.lit(256)] * 4), key, F.lit("ip")).cast("array<string>"), ".")


def _luhn(digits: Column) -> Column:
    """Sum of the check: every second digit from the right doubled; a multiple of ten in a valid number."""
    numbers = F.transform(F.reverse(F.split(digits, "")), lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise(F.when(c.cast("int") * 2 > 9, c.cast("int") * 2 - 9).otherwise(c.cast("int") * 2)))
    return F.aggregate(numbers, F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0)))


def _check_digit(body: Column) -> Column:
    """The last digit that makes a valid number of ``body`` (digits and spacing)."""
    return F.pmod(F.lit(10) - F.pmod(_luhn(F.concat(F.regexp_replace(body, r"\D", ""), F.lit("0"))), F.lit(10)), F.lit(10))


def _card(value: Column, key: str) -> Column:
    """The first digit (the network) and the spacing stay; the last is as far from the right check digit as before."""
    body, last = F.substr(value, F.lit(1), F.length(value) - 1), F.substring(value, -1, 1).cast("int")
    return _let(_reformat(body, key, "card", keep=1), lambda new: F.concat(new, F.pmod(last - _check_digit(body) + _check_digit(new), F.lit(10)).cast("string")))


def _phone(value: Column, key: str) -> Column:
    prefix = F.regexp_extract(value, r"^\+\d{1,3}(?=[ .(-])", 0)
    return _let(prefix, lambda p: F.concat(p, _reformat(F.substr(value, F.length(p) + 1), key, "phone")))


def _named(sounds: dict[str, list[str]], ending: str, digest: Column, attempt: Column) -> Column:
    """A made-up name; each attempt is longer, so that names soon run out of others to collide with."""
    count = (3 if ending == "family" else 2) + MORE_SYLLABLES * attempt
    syllable = lambda k: F.concat(_choose(sounds["onset"], _nibble(digest, 2 * k) + k), _choose(sounds["vowel"], _nibble(digest, 2 * k + 1)))
    stem = F.array_join(F.transform(F.sequence(F.lit(0), count - 1), syllable), "")
    return F.concat(F.regexp_replace(stem, "[aeiouаеиоу]$", ""), _choose(sounds[ending], _nibble(digest, F.lit(60))))


def _name(value: Column, gender: Column, digest: Column, attempt: Column) -> Column:
    """A made-up name in the script of ``value``, with an ending for the gender (``m``, ``f``) or a family (null); capitals as in ``value``."""
    cyrillic = value.rlike(r"\p{IsCyrillic}")
    made = lambda s: F.when(gender == "m", _named(s, "male", digest, attempt)).when(gender == "f", _named(s, "female", digest, attempt)).otherwise(_named(s, "family", digest, attempt))
    name = F.when(cyrillic, made(CYRILLIC)).otherwise(made(LATIN))
    shout = (value == F.upper(value)) & (F.length(value) > 1)
    return F.when(shout, F.upper(name)).otherwise(F.initcap(name))


def usual_gender(value: Column) -> Column:
    """Of a given name by itself: as listed, else by its ending."""
    lower = F.lower(value)
    listed = F.when(lower.isin([n.lower() for n in FEMALE_NAMES]), "f").when(lower.isin([n.lower() for n in MALE_NAMES]), "m")
    return F.coalesce(listed, F.when(lower.rlike("[aeая]$"), "f").otherwise("m"))


def surrogate(cls: Column, value: Column, gender: Column, attempt: Column, key: str) -> Column:
    """The replacement of a value of a class: a pure function of key, class, value, and of a name's gender and attempt."""
    makers = {
        "email": _email(value, key), "secret": _reformat(value, key, "secret", hexadecimal=True), "iban": _reformat(value, key, "iban", keep=2), "ip": _ip(value, key),
        "ssn": _reformat(value, key, "ssn"), "phone": _phone(value, key), "card": _card(value, key),
    }
    named = _let(_digest(key, cls, F.lower(value), attempt.cast("string")), lambda digest: _name(value, F.when(cls == "given", gender), digest, attempt))
    return reduce(lambda rest, k: F.when(cls == k, makers[k]).otherwise(rest), makers, named)


_GAP = "[ \u00a0]"


def person_parts(found: Column) -> Column:
    """Parts of a personal name in order: title, given name, family name; a given name has the gender that its title says."""
    title = F.regexp_extract(found, rf"^(?:{_TITLE})(?=[.\s\u00a0])\.?", 0)
    rest = F.split(F.regexp_replace(F.substr(found, F.length(title) + 1), f"^{_GAP}", ""), _GAP)
    bare = F.regexp_replace(title, r"\.$", "")
    told = F.when(bare.isin(MALE_TITLES), "m").when(bare.isin(FEMALE_TITLES), "f")
    part = lambda c, v, g=None: F.struct(F.lit(c).alias("cls"), v.alias("value"), (F.lit(None).cast("string") if g is None else g).alias("told"))
    return F.filter(F.array(part("title", title), part("given", F.when(F.size(rest) > 1, rest[0]), told), part("family", F.element_at(rest, -1))), lambda p: F.length(p["value"]) > 0)


def parts_of(found: Column) -> Column:
    """What is replaced in a matched string: its parts with their classes."""
    return _let(kind_of(found), lambda kind: F.when(kind == "person", person_parts(found)).otherwise(F.array(F.struct(kind.alias("cls"), found.alias("value"), F.lit(None).cast("string").alias("told")))))


def _names(found: Column) -> Column:
    """Given and family names of a matched string; letter case doesn't make another."""
    return F.transform(F.filter(parts_of(found), lambda p: p["cls"].isin("given", "family")), lambda p: F.struct(p["cls"].alias("cls"), F.lower(p["value"]).alias("value"), p["told"].alias("told")))


def unusual_names(docs: DataFrame, key: str, text_col: str = "text", rounds: int = 20) -> DataFrame:
    """``(cls, value, gender, attempt)`` of the names that aren't replaced by the first name of their usual gender.

    Titles tell the gender of a given name for all documents, so it has one surrogate whatever title stands before it
    ("m" where titles disagree and the name by itself says nothing else). A surrogate won't do if another name of its
    class has the same, or if it is itself a name found in the documents: then two persons would be one. Such names are
    drawn again, each time longer; only what still collides goes into the next round. All other classes are permuted
    within their format and can't collide.
    """
    found = docs.select(F.explode(entities(F.col(text_col))).alias("found")).distinct()
    told = lambda g: F.max((F.col("p.told") == g).cast("int"))
    values = found.select(F.explode(_names(F.col("found"))).alias("p")).groupBy("p.cls", "p.value").agg(told("m").alias("male"), told("f").alias("female"))
    usual = usual_gender(F.col("value"))
    gender = F.when((F.col("male") == 1) & (F.coalesce("female", F.lit(0)) == 0), "m").when((F.col("female") == 1) & (F.coalesce("male", F.lit(0)) == 0), "f").otherwise(usual)
    names = written(values.select("cls", "value", F.when(F.col("cls") == "given", gender).alias("gender"), ((F.col("cls") == "given") & (gender != usual)).alias("other")), "names")
    real = names.select(F.col("cls").alias("c"), F.col("value").alias("v"))
    pending = names
    settled: list[DataFrame] = []
    for attempt in range(rounds):
        drawn = pending.withColumn("made", F.lower(surrogate(F.col("cls"), F.col("value"), F.col("gender"), F.lit(attempt), key)))
        taken = [real, *[s.select(F.col("cls").alias("c"), F.col("made").alias("v")) for s in settled]]
        free = drawn.groupBy("cls", "made").agg(F.min("value").alias("first"))
        for t in taken:
            free = free.join(t, (F.col("cls") == F.col("c")) & (F.col("made") == F.col("v")), "left_anti")
        judged = written(drawn.join(free, ["cls", "made"], "left").withColumn("good", F.coalesce(F.col("first") == F.col("value"), F.lit(False))).drop("first"), "drawn")
        settled.append(judged.where("good").select("cls", "value", "gender", "other", "made", F.lit(attempt).alias("attempt")))
        pending = judged.where("not good").select("cls", "value", "gender", "other")
        if pending.isEmpty():
            return reduce(DataFrame.union, settled).where("attempt > 0 or other").select("cls", "value", "gender", "attempt")
    raise RuntimeError(f"surrogates of names still collide after {rounds} rounds")


def _replace(found: Column, unusual: Column | None, key: str) -> Column:
    """The replacement of a matched string. ``unusual``: map of class and name to gender and attempt."""

    def one(p: Column) -> Column:
        if unusual is None:
            return surrogate(p["cls"], p["value"], usual_gender(p["value"]), F.lit(0), key)
        own = F.element_at(unusual, F.concat_ws("\u001f", p["cls"], F.lower(p["value"])))
        return _let(own, lambda u: surrogate(p["cls"], p["value"], F.coalesce(u["gender"], usual_gender(p["value"])), F.coalesce(u["attempt"], F.lit(0)), key))

    def whole(parts: Column) -> Column:
        new = F.transform(parts, lambda p: F.when(p["cls"] == "title", p["value"]).otherwise(one(p)))
        gaps = F.when(F.size(parts) > 1, F.regexp_extract_all(found, F.lit(_GAP), F.lit(0))).otherwise(F.array().cast("array<string>"))
        return F.array_join(F.zip_with(new, gaps, lambda a, b: F.concat(a, F.coalesce(b, F.lit("")))), "")

    return _let(parts_of(found), whole)


def replace_private(docs: DataFrame, key: str, text_col: str = "text", literal_rows: int = LITERAL_ROWS) -> DataFrame:
    """``docs`` with surrogates in ``text_col``, and ``n_entities``, ``surrogates`` (in order) beside all other columns.

    The same value (of the same class, in any case) has the same surrogate in all documents, so that mentions still
    corefer: a family name with a title, and with a given name. Different values have different ones. All else in a
    text stays byte for byte; null stays null. Rows may repeat, and no column but the text is looked at. Texts are read
    twice, once for the distinct names; they are shuffled only if more than ``literal_rows`` names are replaced in an
    unusual way (see ``unusual_names``), else these few are literals in the plan.
    """
    again = unusual_names(docs, key, text_col)
    few = again.limit(literal_rows + 1).collect()
    text = F.col(text_col)
    marked = docs.withColumn("__found", F.when(text.isNotNull(), entities(text)))
    entry = "struct<gender string, attempt int>"
    if not few:
        unusual = None
    elif len(few) <= literal_rows:
        unusual = F.create_map(*[x for r in few for x in (F.lit(f"{r.cls}\u001f{r.value}"), F.struct(F.lit(r.gender).cast("string").alias("gender"), F.lit(r.attempt).alias("attempt")))])
    else:
        marked = marked.withColumns({"__k1": F.xxhash64(text), "__k2": F.xxhash64(text, F.lit(1))})
        used = marked.where(F.size("__found") > 0).select("__k1", "__k2", F.explode(F.flatten(F.transform("__found", _names))).alias("p")).select("__k1", "__k2", "p.cls", "p.value").distinct()
        maps = used.join(again, ["cls", "value"]).groupBy(F.col("__k1").alias("__m1"), F.col("__k2").alias("__m2")).agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws("\u001f", "cls", "value"), F.struct("gender", "attempt")))).alias("__unusual"))
        marked = marked.join(maps, (F.col("__k1") == F.col("__m1")) & (F.col("__k2") == F.col("__m2")), "left")
        unusual = F.coalesce(F.col("__unusual"), F.expr(f"cast(map() as map<string,{entry}>)".replace("gender string", "gender:string").replace("attempt int", "attempt:int")))
    made = marked.withColumn("__made", F.transform("__found", lambda f: _replace(f, unusual, key)))
    between = F.split(text, ANY, -1)
    joined = F.array_join(F.zip_with(between, F.concat(F.col("__made"), F.array(F.lit(""))), lambda a, b: F.concat(a, b)), "")
    done = made.withColumn("__new", F.when(F.size("__found") > 0, joined).otherwise(text))
    return done.select(*[F.col("__new").alias(c) if c == text_col else F.col(c) for c in docs.columns if c not in ("n_entities", "surrogates")], F.greatest(F.size("__found"), F.lit(0)).alias("n_entities"), F.col("__made").alias("surrogates"))
