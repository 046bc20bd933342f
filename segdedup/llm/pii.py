"""Personal data: keyed surrogates of the same type and format; DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segdedup.llm.common import checkpointed

# What is detected. Alternatives are tried in this order at each place.
_OCTET = r"(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])"
_CAPITAL, _SMALL = r"\p{Lu}", r"\p{Ll}"
EMAIL = r"[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}"
ADDRESS = rf"(?<![0-9.])(?:{_OCTET}\.){{3}}{_OCTET}(?![0-9]|\.[0-9])"
PHONE = r"(?:\+[0-9]{1,3} ?)?\([0-9]{3}\) ?[0-9]{3}[- ][0-9]{4}(?![0-9])|(?<![0-9-])(?:\+[0-9]{1,3}[ -])?[0-9]{3}[-. ][0-9]{3}[-. ][0-9]{4}(?![0-9-])|(?<![0-9+])\+[0-9]{1,3}[ -]?\(?[0-9]{1,4}\)?(?:[ -]?[0-9]{2,4}){1,3}(?![0-9])"
SOCIAL = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
CARD = r"(?<![0-9A-Za-z])[0-9]{4}(?:[ -][0-9]{4}){3}(?![0-9])|(?<![0-9A-Za-z])[0-9]{13,18}(?![0-9A-Za-z])"
PERSON = rf"(?:Mr|Mrs|Ms|Miss|Herr|Frau|Señor|Señora|Monsieur|Madame|Господин|Госпожа)\.? {_CAPITAL}{_SMALL}+(?: {_CAPITAL}{_SMALL}+)?"
ACCOUNT = r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?=(?:[A-Z ]{0,8}[0-9]){8})(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4}){3,7}(?: [A-Z0-9]{1,3})?)(?![A-Za-z0-9])"
_GROUP = "[0-9A-Fa-f]{1,4}"
LONG_ADDRESS = rf"(?<![0-9A-Za-z:])(?:(?:{_GROUP}:){{7}}{_GROUP}|(?:{_GROUP}:){{2,6}}(?::{_GROUP}){{1,5}})(?![0-9A-Za-z:])"
ENTITY = "|".join(f"(?:{p})" for p in (EMAIL, LONG_ADDRESS, ACCOUNT, ADDRESS, PHONE, SOCIAL, CARD, PERSON))
#: A text without any of these holds no entity; far cheaper than ENTITY on most texts.
HINT = r"@|[0-9][0-9)]|[0-9A-Fa-f]:[0-9A-Fa-f:]|[0-9]\.[0-9]|Mr|Ms|Miss|Herr|Frau|Señor|Monsieur|Madame|Господин|Госпожа"
FEMALE = r"^(?:Mrs|Ms|Miss|Frau|Señora|Madame|Госпожа)\b"

# Given names of surrogates by gender and script, and syllables of surnames.
GIVEN = {
    ("f", "latin"): "Anna Berta Clara Dora Elena Flora Greta Hanna Irma Julia Klara Lena Mona Nora Olga Paula".split(),
    ("m", "latin"): "Adam Boris Carl David Emil Felix Georg Hugo Ivan Jakob Karl Leo Martin Nils Oskar Paul".split(),
    ("f", "cyrillic"): "Анна Белла Вера Галина Дарья Елена Жанна Зоя Ирина Клара Лариса Мария Нина Ольга Раиса София".split(),
    ("m", "cyrillic"): "Антон Борис Виктор Григорий Денис Егор Захар Иван Кирилл Лев Максим Никита Олег Павел Роман Семён".split(),
}
LATIN = "ba de fi go hu ka le mi no pu ra se ti vo wu za".split()
CYRILLIC = "ба де фи го ху ка ле ми но пу ра се ти во жу за".split()
ROUNDS = 6


def let(value: Column, body) -> Column:
    """body(value) with the value worked out once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def kind_of(value: Column) -> Column:
    def whole(pattern: str) -> Column:
        return value.rlike(f"^(?:{pattern})$")

    return F.when(F.contains(value, F.lit("@")), "email").when(F.contains(value, F.lit(":")), "long address").when(whole(ACCOUNT), "account").when(whole(ADDRESS), "address").when(whole(SOCIAL), "social").when(whole(PHONE), "phone").when(value.rlike("^[0-9]"), "card").otherwise("person")


def canonical(value: Column) -> Column:
    """What two mentions of one entity have in common: case of emails and addresses and blanks don't matter."""
    return F.when(value.rlike("[@:]"), F.lower(value)).otherwise(F.regexp_replace(value, r"\s+", " "))


def _digest(key: str, *parts: Column, size: int = 15) -> Column:
    """The leading hex digits of a keyed hash."""
    return F.substring(F.sha2(F.concat_ws("\x1f", F.lit(key), *parts), 256), 1, size)


def _number(hexes: Column) -> Column:
    return F.conv(hexes, 16, 10).cast("bigint")


def _permuted(left: Column, right: Column, sizes: tuple[Column, Column], key: str, tweak: Column) -> Column:
    """A keyed permutation of pairs (left < sizes[0], right < sizes[1]); an even number of Feistel rounds."""

    def step(state: Column, i: Column) -> Column:
        size = F.when(i % 2 == 0, sizes[0]).otherwise(sizes[1])
        mixed = F.pmod(state["l"] + _number(_digest(key, tweak, i.cast("string"), state["r"].cast("string"), size=14)), size)
        return F.struct(state["r"].alias("l"), mixed.alias("r"))

    start = F.struct(left.cast("bigint").alias("l"), right.cast("bigint").alias("r"))
    return F.aggregate(F.array(*(F.lit(i) for i in range(ROUNDS))), start, step)


def _digits(value: Column, key: str, tweak: Column) -> Column:
    """A permutation of the digit strings of the value's length (2 to 34)."""
    n = F.length(value)
    half = F.floor(n / 2).cast("int")
    sizes = (F.pow(F.lit(10), half).cast("bigint"), F.pow(F.lit(10), n - half).cast("bigint"))
    state = _permuted(F.substring(value, F.lit(1), half).cast("bigint"), F.substring(value, half + 1, n - half).cast("bigint"), sizes, key, tweak)
    return let(state, lambda s: F.concat(F.lpad(s["l"].cast("string"), half, "0"), F.lpad(s["r"].cast("string"), n - half, "0")))


def _poured(shape: Column, digits: Column, skip: Column, kind: str = "[0-9]") -> Column:
    """The shape with its digits (or characters of another kind), but the first ``skip``, replaced in order."""

    def pour(parts: Column) -> Column:
        chars, new = parts["chars"], parts["new"]

        def step(state: Column, c: Column) -> Column:
            seen = state["seen"] + c.rlike(kind).cast("int")
            swap = c.rlike(kind) & (seen > skip)
            return F.struct(F.concat(state["made"], F.when(swap, F.substring(new, seen - skip, F.lit(1))).otherwise(c)).alias("made"), seen.alias("seen"))

        return F.aggregate(chars, F.struct(F.lit("").alias("made"), F.lit(0).alias("seen")), step)["made"]

    return let(F.struct(F.split(shape, "").alias("chars"), digits.alias("new")), pour)


def _luhn(payload: Column) -> Column:
    """The check digit of a string of digits."""
    n = F.length(payload)
    twice = lambda d: F.when(d > 4, 2 * d - 9).otherwise(2 * d)
    values = F.transform(F.sequence(F.lit(1), n), lambda i: F.when((n - i) % 2 == 0, twice(F.substring(payload, i, F.lit(1)).cast("int"))).otherwise(F.substring(payload, i, F.lit(1)).cast("int")))
    return F.pmod(10 - F.aggregate(values, F.lit(0), lambda a, x: a + x) % 10, F.lit(10))


def _rest97(text: Column) -> Column:
    """The remainder by 97 of a string of digits and capitals, A counting as 10."""

    def step(rest: Column, c: Column) -> Column:
        digit = c.rlike("[0-9]")
        return F.pmod(rest * F.when(digit, 10).otherwise(100) + F.ascii(c) - F.when(digit, 48).otherwise(55), F.lit(97))

    return F.aggregate(F.split(text, ""), F.lit(0), step)


def _account(value: Column, key: str, tweak: Column) -> Column:
    """An account number of the same country, blanks and letters; a right check number stays right."""
    country, check, own = F.substring(value, 1, 2), F.substring(value, 3, 2), F.substring(value, F.lit(5), F.length(value))
    bare = lambda part: F.regexp_replace(part, "[^0-9A-Z]", "")
    start = F.struct(country.alias("c"), check.alias("k"), own.alias("o"), tweak.alias("t"))

    def made(v: Column) -> Column:
        new = _poured(v["o"], _digits(F.regexp_replace(v["o"], "[^0-9]", ""), key, v["t"]), F.lit(0))
        right = _rest97(F.concat(bare(v["o"]), v["c"], v["k"])) == 1
        number = let(new, lambda n: F.concat(F.when(right, F.lpad((98 - _rest97(F.concat(bare(n), v["c"], F.lit("00")))).cast("string"), 2, "0")).otherwise(v["k"]), n))
        return F.concat(v["c"], number)

    return let(start, made)


def _letters(hexes: Column) -> Column:
    return F.translate(hexes, "0123456789abcdef", "bcdfghklmnprstvz")


def _syllables(hexes: Column, cyrillic: Column) -> Column:
    def made(syllables: list[str]) -> Column:
        return F.array_join(F.transform(F.split(hexes, ""), lambda h: F.element_at(F.array(*map(F.lit, syllables)), F.conv(h, 16, 10).cast("int") + 1)), "")

    return F.when(cyrillic, made(CYRILLIC)).otherwise(made(LATIN))


def _tweak(kind: Column, attempt: Column) -> Column:
    return F.concat(kind, F.lit(":"), attempt.cast("string"))


def _surname(name: Column, cyrillic: Column, attempt: Column, key: str) -> Column:
    return F.initcap(_syllables(_digest(key, F.lit("surname"), _tweak(F.lit("person"), attempt), name, size=6), cyrillic))


def _given(name: Column, female: Column, cyrillic: Column, attempt: Column, key: str) -> Column:
    """A name of the pool; at further attempts one with syllables after it, of 16 ** 6."""
    hexes = _digest(key, F.lit("given"), _tweak(F.lit("person"), attempt), name, size=6)
    pick = F.conv(F.substring(hexes, 1, 1), 16, 10).cast("int") + 1
    given = F.lit("")
    for (gender, script), pool in GIVEN.items():
        given = F.when((female == F.lit(gender == "f")) & (cyrillic == F.lit(script == "cyrillic")), F.element_at(F.array(*map(F.lit, pool)), pick)).otherwise(given)
    return F.when(attempt > 0, F.concat(given, _syllables(F.substring(hexes, 2, 5), cyrillic))).otherwise(given)


def _female(value: Column) -> Column:
    return value.rlike(FEMALE)


def _cyrillic(value: Column) -> Column:
    return value.rlike(r"\p{IsCyrillic}")


def _surname_part(value: Column) -> Column:
    """What has the attempt of a person's surname, whoever bears it."""
    return F.concat(F.lit("surname\x1f"), _cyrillic(value).cast("string"), F.lit("\x1f"), F.element_at(F.split(value, " "), -1))


def _given_part(value: Column) -> Column:
    """What has the attempt of a person's given name: gender, given name and surname."""
    return F.concat(F.lit("given\x1f"), _female(value).cast("string"), F.lit("\x1f"), _cyrillic(value).cast("string"), F.lit("\x1f"), F.substring_index(value, " ", -2))


def parts(value: Column) -> Column:
    """The keys under which a canonical entity's attempts are known: itself, or a person's names."""
    person = F.when(F.size(F.split(value, " ")) > 2, F.array(_surname_part(value), _given_part(value))).otherwise(F.array(_surname_part(value)))
    return F.when(kind_of(value) == "person", person).otherwise(F.array(value))


def surrogate(value: Column, attempt: Column, key: str, surname_attempt: Column | None = None) -> Column:
    """The replacement of a detected entity.

    Numbers (phone, social, card) keep their separators and country code and pass through a
    keyed permutation of the strings of their digits; a card keeps its first digit and whether its
    check digit is right, an account number its country and whether its check number is right.
    An address is permuted among the 32-bit addresses; of a 128-bit address the hex digits are
    drawn from a hash, its groups staying as long as they are. So within one attempt different
    numbers of one format never meet. An email gets 14 letters from 56 bits of a hash, as many
    further digits as the old local part, and a domain by the old domain. A person keeps the
    title; the given name is replaced by one of the same gender and script and the surname by
    one of the same script, each by itself and with its own attempt (``attempt`` is the given
    name's), so mentions with and without given name agree.
    """
    tweak = _tweak(kind_of(value), attempt)
    digits = F.regexp_replace(value, "[^0-9]", "")
    country = F.length(F.regexp_replace(F.regexp_extract(value, r"^(\+[0-9]{1,3})(?=[ (-])", 1), "[^0-9]", ""))
    phone = let(F.struct(digits.alias("d"), country.alias("c"), tweak.alias("t")), lambda v: _poured(value, let(F.substring(v["d"], v["c"] + 1, F.length(v["d"])), lambda d: _digits(d, key, v["t"])), v["c"]))
    social = let(F.struct(digits.alias("d"), tweak.alias("t")), lambda v: _poured(value, _digits(v["d"], key, v["t"]), F.lit(0)))

    def checked(v: Column) -> Column:
        first = F.substring(v["d"], 1, 1)
        check = F.pmod(F.substring(v["d"], -1, 1).cast("int") - _luhn(F.concat(first, v["p"])) + _luhn(F.concat(first, v["m"])), F.lit(10))
        return F.concat(v["m"], check.cast("string"))

    payload = F.substring(digits, F.lit(2), F.length(digits) - 2)
    parts = let(F.struct(digits.alias("d"), payload.alias("p"), tweak.alias("t")), lambda v: F.struct(v["d"].alias("d"), v["p"].alias("p"), _digits(v["p"], key, v["t"]).alias("m")))
    card = _poured(value, let(parts, checked), F.lit(1))
    octets = F.split(value, r"\.")
    part = lambda i: F.element_at(octets, i).cast("bigint")
    state = _permuted(part(1) * 256 + part(2), part(3) * 256 + part(4), (F.lit(65536).cast("bigint"), F.lit(65536).cast("bigint")), key, tweak)
    address = let(state, lambda s: F.concat_ws(".", *(x.cast("string") for side in ("l", "r") for x in (F.floor(s[side] / 256), s[side] % 256))))
    low = F.lower(value)
    long_address = let(F.struct(low.alias("v"), _digest(key, tweak, low, size=32).alias("h")), lambda v: _poured(v["v"], v["h"], F.lit(0), "[0-9a-f]"))
    long_address = F.when(value == F.upper(value), F.upper(long_address)).otherwise(long_address)
    local, domain = F.substring_index(low, "@", 1), F.substring_index(low, "@", -1)
    figures = F.length(F.regexp_replace(local, "[^0-9]", ""))
    tail = F.when(figures > 0, F.concat(F.lit("."), F.substring(F.conv(_digest(key, F.lit("figures"), tweak, low), 16, 10), F.lit(1), F.least(figures, F.lit(12))))).otherwise("")
    email = F.concat(_letters(_digest(key, tweak, low, size=14)), tail, F.lit("@"), _letters(_digest(key, F.lit("domain"), domain, size=8)), F.lit(".example."), F.substring_index(domain, ".", -1))
    email = F.when(value == F.upper(value), F.upper(email)).otherwise(email)
    names = F.split(value, " ")
    cyrillic = _cyrillic(value)
    given = _given(F.element_at(names, 2), _female(value), cyrillic, attempt, key)
    surname = _surname(F.element_at(names, -1), cyrillic, F.lit(0) if surname_attempt is None else surname_attempt, key)
    person = F.when(F.size(names) > 2, F.concat_ws(" ", F.element_at(names, 1), given, surname)).otherwise(F.concat_ws(" ", F.element_at(names, 1), surname))
    kind = kind_of(value)
    return F.when(kind == "email", email).when(kind == "long address", long_address).when(kind == "account", _account(value, key, tweak)).when(kind == "address", address).when(kind == "phone", phone).when(kind == "social", social).when(kind == "card", card).otherwise(person)


def mentions(text: Column) -> Column:
    """All entities of a text in order; empty for null."""
    return F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(ENTITY), F.lit(0))).otherwise(F.array().cast("array<string>"))


def changed_attempts(docs: DataFrame, key: str, text: str = "text", most: int = 20) -> DataFrame:
    """(entity, attempt) of the entities (``parts`` of them) whose first surrogate would clash.

    A surrogate clashes if another entity has it too (all but the smallest entity move on) or
    if it is itself an entity of the corpus. Each round gives the clashing ones the next
    attempt, which changes the permutation or hash, until none is left. Persons are told apart
    by their parts: surnames of a script get different surrogates that are no surnames of the
    corpus, and given names of a gender under one surname get different ones. So a whole person
    meets no other, and a clash of given names leaves the surname alone.
    """
    all_of = checkpointed(docs.select(F.explode(mentions(F.col(text))).alias("value")).select(canonical(F.col("value")).alias("value")).distinct())
    value = F.col("value")
    named = all_of.select("value", F.explode(parts(value)).alias("entity"), F.split("value", " ").alias("names"))
    of = F.when(F.startswith("entity", F.lit("surname\x1f")), "surname").when(F.startswith("entity", F.lit("given\x1f")), "given").otherwise("whole")
    # under one surname for a given name, among all of its script for a surname
    scope = F.when(of == "given", F.substring_index("entity", " ", -1)).otherwise("")
    scope = F.concat_ws("\x1f", of, F.when(of != "whole", _cyrillic(value).cast("string")), F.when(of == "given", _female(value).cast("string")), scope)
    name = F.when(of == "surname", F.element_at("names", -1)).when(of == "given", F.try_element_at("names", F.lit(2))).otherwise(value)
    named = named.select("entity", of.alias("of"), scope.alias("scope"), name.alias("name"), _female(value).alias("female"), _cyrillic(value).alias("cyrillic")).dropDuplicates(["entity"])
    now = checkpointed(named.withColumn("attempt", F.lit(0)))
    real = now.where("of = 'surname'").select("scope", F.lower("name").alias("shape"))
    known = checkpointed(real.union(all_of.select(F.lit("whole\x1f").alias("scope"), F.lower("value").alias("shape"))).distinct())
    name, attempt = F.col("name"), F.col("attempt")
    of_names = F.when(F.col("of") == "surname", _surname(name, F.col("cyrillic"), attempt, key)).otherwise(_given(name, F.col("female"), F.col("cyrillic"), attempt, key))
    for _ in range(most):
        made = now.where("of = 'whole'").withColumn("made", surrogate(name, attempt, key)).unionByName(now.where("of != 'whole'").withColumn("made", of_names))
        keyed = made.select("entity", "scope", F.lower("made").alias("shape"))
        first = keyed.groupBy("scope", "shape").agg(F.min("entity").alias("first"), F.count("*").alias("n")).where("n > 1").select("scope", "shape", "first")
        twice = keyed.join(first, ["scope", "shape"]).where("entity != first").select("entity")
        real = keyed.join(known, ["scope", "shape"], "left_semi").select("entity")
        clash = twice.union(real).distinct()
        moved = now.join(clash.withColumn("move", F.lit(1)), "entity", "left")
        after = checkpointed(moved.withColumn("attempt", F.col("attempt") + F.coalesce("move", F.lit(0))).drop("move"))
        if after.agg(F.sum("attempt")).first()[0] == now.agg(F.sum("attempt")).first()[0]:
            return now.where("attempt > 0").select("entity", "attempt")
        now = after
    raise RuntimeError(f"surrogates still clash after {most} attempts")


def replace_entities(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """All rows and columns, entities in ``text`` replaced, and ``n_entities``.

    The same entity gets the same surrogate everywhere, different entities different ones (see
    ``changed_attempts``). The rows pass through without a shuffle unless surrogates clash; then
    documents with such entities are joined with their own few.

    Defined results: null text stays null with 0 entities; empty texts and texts without
    entities stay as they are; repeated rows are treated alike; a column named n_entities is
    replaced.
    """
    found = mentions(F.col(text))
    moved = changed_attempts(docs, key, text)
    marked = docs.withColumn("__found", found)
    attempt = lambda part: F.lit(0)
    clashing = not moved.isEmpty()
    if clashing:
        marks = {"__mark": F.xxhash64(text), "__mark2": F.crc32(F.col(text).cast("binary"))}
        marked = marked.withColumns(marks)
        own = marked.select("__mark", "__mark2", F.explode("__found").alias("value")).select("__mark", "__mark2", F.explode(parts(canonical(F.col("value")))).alias("entity")).distinct()
        own = own.join(moved, "entity").groupBy("__mark", "__mark2").agg(F.map_from_entries(F.collect_list(F.struct("entity", "attempt"))).alias("__moved"))
        marked = marked.join(own, ["__mark", "__mark2"], "left").drop("__mark", "__mark2")
        attempt = lambda part: F.coalesce(F.element_at("__moved", part), F.lit(0))
    whole = lambda m: attempt(F.when(kind_of(m) == "person", _given_part(m)).otherwise(canonical(m)))
    new = F.transform("__found", lambda m: surrogate(m, whole(m), key, attempt(_surname_part(m))))
    between = F.split(F.col(text), ENTITY, -1)
    rebuilt = F.concat(F.element_at(between, 1), F.array_join(F.zip_with(new, F.slice(between, 2, F.greatest(F.size(between), F.lit(1))), lambda a, b: F.concat(a, b)), ""))
    marked = marked.withColumn("n_entities", F.size("__found").cast("long"))
    return marked.withColumn(text, F.when(F.col("n_entities") > 0, rebuilt).otherwise(F.col(text))).drop("__found", *(["__moved"] if clashing else []))
