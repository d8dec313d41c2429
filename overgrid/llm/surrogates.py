"""Surrogate generation for personal data, in DataFrame and SQL functions only.

Entities (mail addresses, phone numbers, card numbers, IPv4 addresses, secrets in hex, names after a title)
are found by one pattern and replaced by keyed surrogates of the same kind: digits stand for digits and
letters for letters of the same script and case, separators stay, card numbers keep their check digit's
validity, names keep the gender that the title tells. An entity's normal form alone decides its surrogate,
so mentions of one entity stay mentions of one entity. A name's last word and the words before it are entities of
their own, so that a person is still the same where only the family name is given. All distinct entities are compared: where two would
get one surrogate, or a surrogate equals a real entity, the later one draws again until none is left. After
some draws each further one is a character or syllable longer, so that a crowded format never runs out of values.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, small

#: Patterns by kind, in order of precedence; titles by gender.
MALE_TITLES = "Mr|Herr|Señor|Monsieur|г-н"
FEMALE_TITLES = "Mrs|Ms|Miss|Frau|Señora|Madame|г-жа"
#: A word of a name, or an initial before one: inner capitals, hyphens and apostrophes belong to it, a genitive 's does not.
WORD = rf"(?!(?:{MALE_TITLES}|{FEMALE_TITLES})(?!\p{{L}}))\p{{Lu}}(?:\.(?= \p{{Lu}})|[\p{{L}}\p{{M}}]*+(?:(?:['’](?=\p{{Lu}}|\p{{L}}{{2}})|-(?=\p{{L}}))[\p{{L}}\p{{M}}]++)*+)"
KINDS = {
    "email": r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}._%+-]++@[\p{L}\p{N}-]+(?:\.[\p{L}\p{N}-]+)+",
    "secret": r"(?<![\p{L}\p{N}])(?=[0-9A-Fa-f]*[0-9])[0-9A-Fa-f]{32,}+(?![\p{L}\p{N}])",
    "card": r"(?<![\p{L}\p{N}.+-])\d{4}(?:[ -]?\d{4}){2}[ -]?\d{1,7}(?![\p{L}\p{N}])",
    "phone": r"(?<![\p{L}\p{N}])(?:\+\d{1,3}[ .-]?)?\(\d{2,4}\)[ .-]?\d{3,4}[ .-]?\d{3,4}(?!\d)|(?<![\p{L}\p{N}])\+\d{1,3}(?:[ .-]?\d{2,4}){2,5}(?!\d)|(?<![\p{L}\p{N}.-])\d{3}[.-]\d{3}[.-]\d{4}(?![\d.-])",
    "ip": r"(?<![\p{L}\p{N}.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?![\p{L}\p{N}]|\.\d)",
    "name": rf"(?<!\p{{L}})(?:{MALE_TITLES}|{FEMALE_TITLES})\.?(?: {WORD})++",
}
PATTERN = "|".join(f"(?:{p})" for p in KINDS.values())
TITLED = rf"^(?:{MALE_TITLES}|{FEMALE_TITLES})\.? "
#: Only texts with one of these can hold an entity; the full pattern runs over those alone.
HINT = rf"[0-9@]|(?:{MALE_TITLES}|{FEMALE_TITLES})\.? \p{{Lu}}"

#: Given names and syllables of family names by script and gender; letters by script.
GIVEN = {"latin": {"m": "Albin Benno Carlo Dario Emil Fabio Gero Hugo Ivo Jonas Kilian Linus Mauro Nilo Oskar Pavel".split(),
                   "f": "Alma Bianca Clara Dora Elin Fiona Greta Hanna Irma Jule Kira Lea Mira Nora Olga Paula".split()},
         "cyrillic": {"m": "Антон Борис Виктор Глеб Денис Егор Захар Иван Кирилл Лев Максим Никита Олег Павел Роман Степан".split(),
                      "f": "Анна Белла Вера Галина Дарья Елена Зоя Инна Кира Лидия Мария Нина Ольга Полина Раиса София".split()}}
SYLLABLES = {"latin": "bar cor den fal gur hem kol lin mar nev osk pel run sab tor vik".split(),
             "cyrillic": "бар вол гор дан жук зим кал лоб мир нов пет рад сок тар фед шил".split()}
#: After so many draws an entity's surrogates grow with each one.
DRAWS = 3
CYRILLIC, ACCENTED = "абвгдежзиклмнопрстуфхцчшэюя", "áàâäçéèêëíîïñóôöúùûüß"


def _at(values, index: Column) -> Column:
    return F.element_at(F.split(F.lit(" ".join(values)), " "), (index % len(values)).cast("int") + 1)


def _byte(stream: Column, k: Column) -> Column:
    """Byte ``k`` of a stream of 256 hex digits, as an integer."""
    return F.conv(F.substring(stream, (k % 128) * 2 + 1, F.lit(2)), 16, 10).cast("int")


def _stream(*parts: Column) -> Column:
    base = F.concat_ws("\u0001", *parts)
    return F.concat(*[F.sha2(F.concat_ws("\u0001", base, F.lit(str(i))), 256) for i in range(4)])


def _redrawn(text: Column, stream: Column, hexa: bool = False) -> Column:
    """Each digit and letter replaced by one of its class; the k-th such character takes byte k of the stream."""
    def step(acc, c):
        v = _byte(stream, acc["k"])
        pick = lambda s: F.substring(F.lit(s), v % len(s) + 1, F.lit(1))
        lower = F.lower(c)
        if hexa:
            new = F.when(lower.rlike("[0-9a-f]"), pick("0123456789abcdef"))
        else:
            new = (F.when(c.rlike("[0-9]"), pick("0123456789")).when(lower.rlike("[a-z]"), pick("abcdefghijklmnopqrstuvwxyz"))
                   .when(lower.rlike(r"\p{IsCyrillic}"), pick(CYRILLIC)).when(lower.rlike(r"\p{L}"), pick(ACCENTED)))
        cased = F.when(c != lower, F.upper(new)).otherwise(new)
        return F.struct(F.concat(acc["out"], F.coalesce(cased, c)).alias("out"), (acc["k"] + F.when(new.isNull(), 0).otherwise(1)).alias("k"))
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("k"))
    return F.aggregate(F.split(text, ""), start, step)["out"]


def _luhn_sum(digits: Column) -> Column:
    """The check sum of a digit string, last digit not doubled."""
    places = F.split(F.reverse(digits), "")
    value = lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise(c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0))
    return F.aggregate(F.transform(places, value), F.lit(0), lambda a, x: a + x)


def _last_digit_set(number: Column, valid: Column) -> Column:
    digits = F.regexp_replace(number, "[^0-9]", "")
    base = F.concat(F.substring(digits, F.lit(1), F.length(digits) - 1), F.lit("0"))
    check = (10 - _luhn_sum(base) % 10) % 10
    return F.when(valid, F.concat(F.substring(number, F.lit(1), F.length(number) - 1), check.cast("string"))).otherwise(number)


def _kind(raw: Column) -> Column:
    found = F.lit(None).cast("string")
    for name, pattern in reversed(KINDS.items()):
        found = F.when(raw.rlike(f"^(?:{pattern})$"), F.lit(name)).otherwise(found)
    return found


def _normal(kind: Column, raw: Column) -> Column:
    """What mentions of one entity have in common: case and punctuation don't count; a title does not either."""
    return (F.when(kind.isin("card", "phone"), F.regexp_replace(raw, "[^0-9]", ""))
            .when(kind == "name", F.lower(F.regexp_replace(raw, TITLED, "")))
            .otherwise(F.lower(raw)))


def _normal_of(kind: Column, normal: Column, surrogate: Column) -> Column:
    """The normal form that a surrogate would have as an entity; given names carry their gender in front."""
    return F.when(kind == "given", F.concat(F.substring(normal, F.lit(1), F.lit(2)), F.lower(surrogate))).otherwise(_normal(kind, surrogate))


def _gender(raw: Column) -> Column:
    return F.when(raw.rlike(f"^(?:{FEMALE_TITLES})\\b"), F.lit("f")).otherwise(F.lit("m"))


def _with_surrogate(df: DataFrame, attempt: Column, key: str) -> DataFrame:
    """``df(kind, raw, normal, ...)`` with ``sur``. The streams are columns of a step of their own: written out where
    they are read, they would make a plan of many thousand nodes, which fills the driver's memory."""
    raw = F.col("raw")
    of_entity, of_domain = _streams(F.col("kind"), raw, F.col("normal"), attempt, key)
    df = df.withColumns({"__attempt": attempt, "__stream": of_entity, "__domain": of_domain})
    sur = _surrogate(F.col("kind"), raw, F.col("normal"), F.col("__attempt"), key, (F.col("__stream"), F.col("__domain")))
    return df.withColumn("sur", sur).drop("__attempt", "__stream", "__domain")


def _streams(kind: Column, raw: Column, normal: Column, attempt: Column, key: str) -> tuple[Column, Column]:
    """What an entity's surrogate is drawn from, and what a mail domain's is."""
    return _stream(F.lit(key), kind, normal, attempt.cast("string")), _stream(F.lit(key), F.lit("domain"), F.lower(F.substring_index(raw, "@", -1)))


def _surrogate(kind: Column, raw: Column, normal: Column, attempt: Column, key: str, streams: tuple[Column, Column] | None = None) -> Column:
    """The surrogate in the format of ``raw``; for one normal form and attempt, the same but for that format. Attempts
    beyond DRAWS add a letter, digit or syllable each; an address gets octets above 255, which no real one has."""
    more = F.greatest(attempt - DRAWS, F.lit(0))
    stream, domain_stream = streams or _streams(kind, raw, normal, attempt, key)
    local, domain = F.substring_index(raw, "@", 1), F.substring_index(raw, "@", -1)
    top = F.substring_index(domain, ".", -1)
    inner = F.substring(domain, F.lit(1), F.length(domain) - F.length(top) - 1)
    of_domain = _redrawn(inner, domain_stream)
    safe = F.when(top == F.upper(top), F.lit("EXAMPLE")).otherwise(F.lit("example"))  # a top level that no real address has
    email = F.concat(_redrawn(F.concat(local, F.repeat(F.lit("a"), more)), stream), F.lit("@"), of_domain, F.lit("."), safe)
    zeros = F.repeat(F.lit("0"), more)
    code = F.regexp_extract(raw, r"^\+\d{1,3}(?=[ .(-])", 0)
    phone = F.concat(code, _redrawn(F.concat(F.substring(raw, F.length(code) + 1, F.length(raw)), zeros), stream))
    high = lambda i: (_byte(stream, F.lit(i)) * 256 + _byte(stream, F.lit(i + 4))) % 744 + 256
    octet = lambda i: F.when(more > 0, high(i)).otherwise(_byte(stream, F.lit(i)) % 254 + 1).cast("string")
    ip = F.concat_ws(".", *[octet(i) for i in range(4)])
    digits = F.regexp_replace(raw, "[^0-9]", "")
    card = _last_digit_set(_redrawn(F.concat(raw, zeros), stream), _luhn_sum(digits) % 10 == 0)
    title = F.regexp_extract(raw, TITLED, 0)
    families, givens = [], []
    for script in ("latin", "cyrillic"):
        syllable = lambda i: _at(SYLLABLES[script], _byte(stream, i))  # noqa: B023, E731
        added = F.when(more > 0, F.array_join(F.transform(F.sequence(F.lit(5), more + 4), syllable), "")).otherwise("")
        families.append(F.initcap(F.concat(*[syllable(F.lit(i)) for i in range(1, 5)], added)))
        given = F.when(normal.startswith("f:"), _at(GIVEN[script]["f"], _byte(stream, F.lit(0)))).otherwise(_at(GIVEN[script]["m"], _byte(stream, F.lit(0))))
        givens.append(F.concat(given, added))
    cyrillic, shout = raw.rlike(r"\p{IsCyrillic}"), raw.rlike(rf"^(?:{TITLED[1:]})?\p{{Lu}}[\p{{Lu}}\p{{M}}'’ .-]+$")
    cased = lambda x: F.when(shout, F.upper(x)).otherwise(x)
    name = F.concat(title, cased(F.when(cyrillic, families[1]).otherwise(families[0])))
    given = cased(F.when(cyrillic, givens[1]).otherwise(givens[0]))
    return (F.when(kind == "email", email).when(kind == "phone", phone).when(kind == "ip", ip).when(kind == "card", card)
            .when(kind == "secret", _redrawn(F.concat(raw, zeros), stream, hexa=True)).when(kind == "name", name).when(kind == "given", given))


def _entities(df: DataFrame, text_col: str) -> DataFrame:
    """Adds ents (the mentions in order) and gaps (the texts around them, one more)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    none = F.array().cast("array<string>")
    ents = F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(PATTERN), 0)).otherwise(none)
    return df.withColumn("__ents", ents)


def redraws(entities: DataFrame, key: str) -> DataFrame:
    """``entities(kind, normal, raw)`` -> (kind, normal, attempt) of those whose first surrogate was taken.

    Each pass compares all distinct entities with all surrogates; a surrogate is kept by the entity that had it
    first (fewest draws, then smallest normal form), and never equals the normal form of a real entity. From DRAWS on
    the values to draw from multiply with each pass, so the passes end whatever the number of entities.
    """
    all_ = cut(entities.groupBy("kind", "normal").agg(F.min("raw").alias("raw")).withColumn("attempt", F.lit(0)).withColumn("kept", F.lit(None).cast("string")))
    real = all_.select(F.col("kind").alias("k"), F.col("normal").alias("n"))
    while True:
        new = _normal_of(F.col("kind"), F.col("normal"), F.col("sur"))
        drawn = _with_surrogate(all_, F.col("attempt"), key)
        drawn = drawn.withColumn("sur", F.when(F.col("kept").isNull(), new).otherwise(F.col("kept")))
        rank = F.row_number().over(Window.partitionBy("kind", "sur").orderBy("attempt", "normal"))
        drawn = drawn.withColumn("rank", rank).join(real, (F.col("kind") == F.col("k")) & (F.col("sur") == F.col("n")), "left")
        drawn = cut(drawn.select("kind", "normal", "raw", "attempt", "sur", ((F.col("rank") > 1) | F.col("n").isNotNull()).alias("again")))
        if drawn.where("again").isEmpty():
            return all_.where("attempt > 0").select("kind", "normal", "attempt")
        all_ = drawn.select("kind", "normal", "raw", (F.col("attempt") + F.col("again").cast("int")).alias("attempt"), F.when(~F.col("again"), F.col("sur")).alias("kept"))


def pseudonymise(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", key: str = "overgrid") -> DataFrame:
    """One row per input row: doc_id, text with surrogates, n_entities, and one count for each kind.

    Texts without entities, empty and null texts come back as they are; rows that repeat are treated alike;
    an empty table gives an empty result. Other columns are not read.
    """
    docs = df.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.monotonically_increasing_id().alias("row"))
    docs = _entities(docs, "text")
    holds = F.size("__ents") > 0
    gaps = F.split("text", PATTERN, -1)
    parts = F.arrays_zip(gaps.alias("gap"), F.col("__ents").alias("raw"))
    rows = docs.where(holds).select("doc_id", "row", F.posexplode(parts).alias("at", "x")).select("doc_id", "row", "at", "x.gap", "x.raw")
    rows = rows.withColumn("kind", _kind(F.col("raw"))).withColumn("gap", F.coalesce("gap", F.lit("")))
    raw, title = F.col("raw"), F.regexp_extract("raw", TITLED, 0)
    words = F.regexp_replace("raw", TITLED, "")
    first, last = F.regexp_extract(words, r"^(.*) \S+$", 1), F.regexp_extract(words, r"(\S+)$", 1)
    part = lambda kind, normal, what, before: F.struct(kind.alias("kind"), normal.alias("normal"), what.alias("raw"), before.alias("before"))
    family = lambda before: part(F.lit("name"), _normal(F.lit("name"), last), last, before)
    given = part(F.lit("given"), F.concat(_gender(raw), F.lit(":"), F.lower(first)), first, F.concat("gap", title))
    named = F.when(first == "", F.array(family(F.concat("gap", title)))).otherwise(F.array(given, family(F.lit(" "))))
    parts = F.when(F.col("kind") == "name", named).otherwise(F.array(part(F.col("kind"), _normal(F.col("kind"), raw), raw, F.col("gap"))))
    rows = rows.select("doc_id", "row", "at", F.posexplode(parts).alias("of", "x")).select("doc_id", "row", "at", "of", "x.*")
    again = redraws(rows.where(F.col("raw").isNotNull()).select("kind", "normal", "raw"), key)
    rows = rows.join(small(cut(again)), ["kind", "normal"], "left")
    rows = _with_surrogate(rows, F.coalesce(F.col("attempt"), F.lit(0)), key)
    sur = F.col("sur")
    rows = rows.select("doc_id", "row", "kind", F.struct("at", "of", F.concat("before", F.coalesce(sur, F.lit(""))).alias("piece")).alias("piece"))
    counts = [F.count_if(F.col("kind") == k).alias(f"n_{k}") for k in KINDS]
    done = rows.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.sort_array(F.collect_list("piece")).alias("pieces"), F.count_if(F.col("kind") != "given").alias("n_entities"), *counts)
    done = done.select("doc_id", F.array_join(F.transform("pieces", lambda p: p["piece"]), "").alias("text"), "n_entities", *[f"n_{k}" for k in KINDS])
    zero = [F.lit(0).cast("long").alias(c) for c in ["n_entities", *[f"n_{k}" for k in KINDS]]]
    return docs.where(~holds).select("doc_id", "text", *zero).unionByName(done)
