"""Surrogate generation: detected entities receive keyed, type-consistent replacements.

Entities: e-mail and IPv4 addresses, telephone, card, account and social security numbers, names after a form of address.
A surrogate keeps the format: every digit stays a digit, every letter a letter of its script and case, signs stay. It is
a keyed bijection of the entity (each character is shifted by a SHA-256 chain of the key and the characters before it,
once forwards and once backwards), so different entities stay different and equal ones stay equal, in any document,
without a table. E-mail domains and surnames are replaced on their own, so they stay recognisable across addresses and
persons. Card and account numbers keep whether their check digits are right. A given name comes from a list of its gender
and script and may meet another's; such collisions are looked for over all persons of the table and settled by new
attempts until all surrogates differ. So a given name's surrogate may be another one in another table; all else depends
on the key alone.

A person is gender, given name and surname, whatever the form of address looks like. In a text that names a person after
a form of address, the bare full name, surname and given name become the same surrogates; where two persons of a text
share a name, a bare mention takes the one named first. Persons who are nowhere in a text named after a form of address,
and names of more than two words beyond the second, aren't found.

Defined cases: a null text stays null and has no entities, an empty one stays empty; repeated rows are treated alike; an
empty table gives no rows; very long texts are read whole; further columns are ignored; rows may have a null id.

All of it is DataFrame expressions. Texts are not shuffled, unless there are collisions to settle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.llm.common import bounded, discard, documents, numbered, stored

# Alphabets that a character is replaced within, lower case; names are replaced within vowels and consonants.
DIGITS = "0123456789"
LATIN = "abcdefghijklmnopqrstuvwxyz"
CYRILLIC = "абвгдежзийклмнопрстуфхцчшщъыьэюя"
GREEK = "αβγδεζηθικλμνξοπρστυφχψω"
ACCENTED = "àâäåáãæçèéêëěęíîïìñńóôöøòõœúùûüůýßłśšžżźćčřďťňą"
LATIN_SOUNDS = ("aeiou", "bcdfghjklmnpqrstvwxyz", "àâäåáãæèéêëěęíîïìóôöøòõœúùûüůýą", "çñńßłśšžżźćčřďťň")
CYRILLIC_SOUNDS = ("аеиоуыэюя", "бвгджзйклмнпрстфхцчшщъь")
PLAIN = (DIGITS, LATIN, CYRILLIC, GREEK, ACCENTED)
SOUNDS = (DIGITS, *LATIN_SOUNDS, *CYRILLIC_SOUNDS, GREEK)
GIVEN = {
    ("f", "latin"): ("Anna", "Clara", "Elena", "Ines", "Julia", "Laura", "Maria", "Nora", "Paula", "Sofia", "Teresa", "Vera"),
    ("m", "latin"): ("Adam", "Bruno", "Carl", "Daniel", "Felix", "Hugo", "Leon", "Martin", "Oscar", "Paul", "Simon", "Victor"),
    ("f", "cyrillic"): ("Анна", "Вера", "Дарья", "Елена", "Ирина", "Мария", "Нина", "Ольга"),
    ("m", "cyrillic"): ("Антон", "Борис", "Виктор", "Денис", "Иван", "Михаил", "Олег", "Павел"),
}
FEMALE = "Mrs|Ms|Miss|Frau|Madame|Mme|Señora|Sra|Госпожа"
MALE = "Mr|Herr|Monsieur|Señor|Sr|Господин"
#: A word of a name: a capital letter and letters, apostrophes or hyphens.
TOKEN = r"\p{Lu}(?:[\p{L}'’-]*\p{L})"
OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
#: Kinds in the order in which they are tried at a place.
KINDS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}",
    "ipv4": rf"(?<![\w.]){OCTET}(?:\.{OCTET}){{3}}(?![\w]|\.\d)",
    "ssn": r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])",
    "phone": r"(?:(?<![\w+])\+\d(?:[ .()-]{0,2}\d){6,14}|(?<![\w+(])\(\d{2,4}\)[ .-]?\d{3,4}[ .-]?\d{3,4}|(?<![\w.+-])\d{3}[ .-]\d{3}[ .-]\d{4}|(?<![\w.+-])0\d(?:[ .-]\d{2}){4}|(?<![\w+])\d{1,3}[ .-]\(?\d{2,4}\)?[ .-]\d{3}[ .-]?\d{4})(?!\w)",
    "card": r"(?<!\w)\d(?:[ -]?\d){12,18}(?!\w)",
    "account": r"(?<!\w)[A-Z]{2}\d{2}(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4}){3,7}(?: [A-Z0-9]{1,3})?)(?!\w)",
    "name": rf"(?<!\w)(?:{FEMALE}|{MALE})\.? {TOKEN}(?: {TOKEN})?",
}
ANY = "|".join(f"(?:{p})" for p in KINDS.values())
#: Bare mentions: two words of a name in a row, or one.
BARE = rf"(?<!\w){TOKEN}(?: {TOKEN})?(?!\w)"
#: From this attempt on, a given name is replaced letter by letter as well, so that every name has a free surrogate.
LAST_LISTED = 4
#: The session's setting that holds the key of the registered query, and the key without it: for tests, not for use.
KEY_SETTING, TEST_KEY = "spark.goodcrawl.surrogate.key", "surrogate-key"


def _digest(*parts: Column | str) -> Column:
    return F.sha2(F.concat_ws("|", *[F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts]).cast("binary"), 256)


def _number(digest: Column, below: int) -> Column:
    """A number from 0 to below - 1 out of a digest."""
    return F.pmod(F.conv(F.substring(digest, 1, 12), 16, 10).cast("long"), F.lit(below)).cast("int")


def _shifted(text: Column, seed: Column, alphabets) -> Column:
    """One pass: each character of an alphabet moves within it by a digest of the characters of alphabets before it."""

    def step(state: Column, c: Column) -> Column:
        low = F.lower(c)
        new, known = c, F.lit(False)
        for a in alphabets:
            at = F.instr(F.lit(a), low)
            moved = F.substring(F.lit(a), F.pmod(at - 1 + _number(state["h"], len(a)), F.lit(len(a))).cast("int") + 1, F.lit(1))
            new = F.when(at > 0, F.when(c == low, moved).otherwise(F.upper(moved))).otherwise(new)
            known = known | (at > 0)
        return F.struct(F.concat(state["out"], new).alias("out"), F.when(known, _digest(state["h"], low)).otherwise(state["h"]).alias("h"))

    return F.aggregate(F.split(text, ""), F.struct(F.lit("").alias("out"), seed.alias("h")), step, lambda s: s["out"])


def keyed(text: Column, kind: str, key: str, attempt: Column, alphabets=PLAIN) -> Column:
    """Format-preserving keyed bijection of a string."""
    seed = lambda way: _digest(key, kind, way, attempt)
    return F.reverse(_shifted(F.reverse(_shifted(text, seed("there"), alphabets)), seed("back"), alphabets))


def _luhn(digits: Column) -> Column:
    """Check digit of a digit string."""
    each = F.transform(F.split(F.reverse(digits), ""), lambda c, i: F.when(i % 2 == 0, c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0)).otherwise(c.cast("int")))
    return F.pmod(10 - F.pmod(F.aggregate(each, F.lit(0), lambda a, b: a + b), F.lit(10)), F.lit(10))


def _card(entity: Column, key: str, attempt: Column) -> Column:
    """All digits but the last are replaced; the last keeps its distance from the right check digit."""
    body, last = F.substring(entity, F.lit(1), F.length(entity) - 1), F.right(entity, F.lit(1)).cast("int")
    only = lambda x: F.regexp_replace(x, r"\D", "")
    new = keyed(body, "card", key, attempt)
    return F.concat(new, F.pmod(_luhn(only(new)) + last - _luhn(only(body)), F.lit(10)).cast("string"))


def _account_check(country: Column, rest: Column) -> Column:
    """The right check digits (2 to 98) of an account number's country and rest: letters count 10 to 35, modulo 97."""
    value = lambda c: F.instr(F.lit(DIGITS + LATIN.upper()), c) - 1
    chars = F.split(F.regexp_replace(F.concat(rest, country, F.lit("00")), " ", ""), "")
    left = F.aggregate(chars, F.lit(0), lambda a, c: F.pmod(a * F.when(value(c) > 9, 100).otherwise(10) + value(c), F.lit(97)).cast("int"))
    return F.lit(98) - left


def _account(entity: Column, key: str, attempt: Column) -> Column:
    """Country kept, account replaced; the check digits keep their distance from the right ones."""
    country, check, rest = F.left(entity, F.lit(2)), F.substring(entity, 3, 2).cast("int"), F.substring(entity, F.lit(5), F.length(entity))
    new = keyed(rest, "account", key, attempt)
    digits = F.pmod(_account_check(country, new) - 2 + check - _account_check(country, rest), F.lit(97)) + 2
    return F.concat(country, F.lpad(digits.cast("string"), 2, "0"), new)


def _ipv4(entity: Column, key: str, attempt: Column) -> Column:
    """Four Feistel rounds over the two halves of the address."""
    o = F.transform(F.split(entity, r"\."), lambda x: x.cast("long"))
    start = F.struct((F.get(o, 0) * 256 + F.get(o, 1)).alias("l"), (F.get(o, 2) * 256 + F.get(o, 3)).alias("r"))
    rounds = F.array(*[F.lit(i) for i in range(4)])
    turn = lambda s, i: F.struct(s["r"].alias("l"), F.pmod(s["l"] + _number(_digest(key, "ipv4", i, attempt, s["r"]), 65536), F.lit(65536)).cast("long").alias("r"))
    show = lambda s: F.concat_ws(".", *[x.cast("long").cast("string") for x in (F.floor(s["l"] / 256), s["l"] % 256, F.floor(s["r"] / 256), s["r"] % 256)])
    return F.aggregate(rounds, start, turn, show)


def _is_title(title: Column, pattern: str) -> Column:
    return title.rlike(f"^(?:{pattern})\\.?$")


def _name(entity: Column, key: str, attempt: Column) -> Column:
    parts = F.split(entity, " ")
    title, surname = F.get(parts, 0), F.element_at(parts, -1)
    given = F.get(parts, 1)
    listed = F.lit(None).cast("string")
    for (gender, script), names in GIVEN.items():
        fits = _is_title(title, FEMALE if gender == "f" else MALE) & (given.rlike(r"\p{IsCyrillic}") if script == "cyrillic" else ~given.rlike(r"\p{IsCyrillic}"))
        listed = F.when(fits, F.get(F.array(*[F.lit(n) for n in names]), _number(_digest(key, "given", F.lower(given), attempt), len(names)))).otherwise(listed)
    first = F.when(attempt < LAST_LISTED, listed).otherwise(keyed(given, "given", key, F.lit(0), SOUNDS))
    return F.concat_ws(" ", title, F.when(F.size(parts) > 2, first), keyed(surname, "surname", key, F.lit(0), SOUNDS))


def kind_of(entity: Column) -> Column:
    out = F.lit(None).cast("string")
    for kind in reversed(KINDS):
        pattern = KINDS[kind]
        out = F.when(entity.rlike(f"^(?:{pattern})$"), kind).otherwise(out)
    return out


def surrogate(entity: Column, key: str, attempt: Column | None = None) -> Column:
    """The replacement of one entity as the text has it."""
    attempt = F.lit(0) if attempt is None else attempt
    kind = kind_of(entity)
    at = F.instr(entity, "@")
    tail = F.regexp_extract(entity, r"\.[A-Za-z]{2,}$", 0)
    domain = F.substring(entity, at + 1, F.length(entity) - at - F.length(tail))
    email = F.concat(keyed(F.substring(entity, F.lit(1), at - 1), "local", key, attempt), F.lit("@"), keyed(domain, "domain", key, F.lit(0)), tail)
    country = F.regexp_extract(entity, r"^(?:\+(?:\d{1,3}(?=[ .(-])|[17]|\d{2}))?", 0)
    phone = F.concat(country, keyed(F.substring(entity, F.length(country) + 1, F.length(entity)), "phone", key, attempt))
    return F.when(kind == "email", email).when(kind == "ipv4", _ipv4(entity, key, attempt)).when(kind == "phone", phone).when(kind == "card", _card(entity, key, attempt)).when(kind == "account", _account(entity, key, attempt)).when(kind == "name", _name(entity, key, attempt)).otherwise(keyed(entity, "ssn", key, attempt))


def canonical(entity: Column) -> Column:
    """What equal entities have in common: an address in lower case; a person's gender and names; a number's kind and its letters and digits."""
    kind, parts = kind_of(entity), F.split(F.lower(entity), " ")
    gender = F.when(_is_title(F.get(F.split(entity, " "), 0), FEMALE), "f").otherwise("m")
    person = F.concat_ws(" ", gender, F.slice(parts, 2, 2))
    plain = F.regexp_replace(F.lower(entity), r"[^\p{L}\p{N}.]" , "")
    other = F.when(kind == "ipv4", plain).otherwise(F.regexp_replace(plain, r"\.", ""))
    return F.concat_ws(":", kind, F.when(kind == "email", F.lower(entity)).when(kind == "name", person).otherwise(other))


def entities(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Distinct entities of the whole table: entity, as written."""
    found = docs.select(F.explode(F.regexp_extract_all(docs[text_col], F.lit(ANY), F.lit(0))).alias("entity"))
    return found.distinct()


def ledger(found: DataFrame, key: str) -> DataFrame:
    """found: distinct entities -> entity, kind, attempt, surrogate; no two different entities share a surrogate.

    Of entities that collide, the one of most attempts keeps its own (``LAST_LISTED`` are most: from there a surrogate
    doesn't change any more, and two such differ), then the least; the others make another one, until none is left. So
    an entity makes ``LAST_LISTED`` attempts for a listed name and the loop ends. Spellings of one entity (canonical
    form) move together, so they stay one.
    """
    now = stored(found.withColumns({"canon": canonical(F.col("entity")), "attempt": F.lit(0)}), "pii-ledger")
    while True:
        made = stored(now.withColumn("surrogate", surrogate(F.col("entity"), key, F.col("attempt"))).withColumn("shown", canonical(F.col("surrogate"))), "pii-made")
        stays = F.struct((-F.least("attempt", F.lit(LAST_LISTED))).alias("tried"), "canon")
        least = made.groupBy("shown").agg(F.min(stays)["canon"].alias("first"), F.min("canon").alias("lo"), F.max("canon").alias("hi")).where("lo != hi").select("shown", "first")
        again = stored(made.join(least, "shown").where("canon != first").select("canon").distinct(), "pii-again")
        if again.isEmpty():
            return made.select("entity", kind_of(F.col("entity")).alias("kind"), "attempt", "surrogate")
        moved = again.withColumn("more", F.lit(1))
        after = stored(made.join(moved, "canon", "left").select("entity", "canon", (F.col("attempt") + F.coalesce("more", F.lit(0))).alias("attempt")), "pii-ledger")
        discard(now, made)
        now = after


def _rewritten(text: Column, found: Column, gaps: Column, new: Column) -> Column:
    pairs = F.zip_with(gaps, new, lambda g, s: F.concat(g, F.coalesce(s, F.lit(""))))
    return F.when(F.size(found) > 0, F.array_join(pairs, "")).otherwise(text)


def _bare(gap: Column, names: Column, shown: Column) -> Column:
    """A stretch of text with the bare mentions of the names (full names, surnames, given names) replaced by what is shown for them."""
    of = lambda x: F.get(shown, F.array_position(names, x).cast("int") - 1)
    found = F.regexp_extract_all(gap, F.lit(BARE), F.lit(0))
    word = lambda x: F.coalesce(F.when(F.array_contains(names, x), of(x)), x)
    new = F.transform(found, lambda m: F.when(F.array_contains(names, m), of(m)).otherwise(F.array_join(F.transform(F.split(m, " "), word), " ")))
    pairs = F.zip_with(F.split(gap, BARE, -1), new, lambda g, s: F.concat(g, F.coalesce(s, F.lit(""))))
    return F.when(F.size(found) > 0, F.array_join(pairs, "")).otherwise(gap)


def _name_book(found: Column) -> Column:
    """Of names as found (title, given, surname): full names, then surnames, then given names, in the order of the text."""
    parts = F.transform(found, lambda e: F.split(e, " "))
    full = F.transform(parts, lambda p: F.when(F.size(p) > 2, F.concat_ws(" ", F.get(p, 1), F.get(p, 2))).otherwise(F.get(p, 1)))
    surname = F.transform(parts, lambda p: F.element_at(p, -1))
    given = F.transform(parts, lambda p: F.get(p, 1))
    return F.concat(full, surname, given)


def replaced(docs: DataFrame, key: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, text with surrogates, entities (array as found), kinds (array). Whoever has the key can undo the surrogates: keep it secret."""
    if not key:
        raise ValueError("surrogates need a key")
    rows = docs.select(docs[id_col].alias("_id"), docs[text_col].alias("_t"))
    book = ledger(entities(rows, "_t"), key)
    moved = stored(book.where("attempt > 0").select("entity", "attempt"), "pii-moved")
    nothing = F.expr("CAST(array() AS ARRAY<STRING>)")
    if moved.isEmpty():
        rows = rows.withColumn("_a", F.lit(None).cast("map<string,int>"))
    else:  # attempts of the entities that moved, brought to the rows that hold one
        rows = numbered(rows, {"_id": "_id", "_t": "_t"}, "pii-rows")
        held = rows.select("rid", F.explode(F.array_distinct(F.regexp_extract_all("_t", F.lit(ANY), F.lit(0)))).alias("entity")).join(bounded(moved), "entity")
        own = held.groupBy("rid").agg(F.map_from_entries(F.collect_list(F.struct("entity", "attempt"))).alias("_a"))
        rows = rows.join(own, "rid", "left").drop("rid")
    rows = rows.withColumn("_e", F.coalesce(F.regexp_extract_all("_t", F.lit(ANY), F.lit(0)), nothing))
    gaps = F.when(F.size("_e") > 0, F.split("_t", ANY, -1)).otherwise(nothing)
    attempt = lambda e: F.coalesce(F.element_at(F.col("_a"), e), F.lit(0))
    rows = rows.select("_id", "_t", "_e", gaps.alias("_g"), F.transform("_e", lambda e: surrogate(e, key, attempt(e))).alias("_s"), F.transform("_e", lambda e: kind_of(e)).alias("_k"))
    named = lambda c: F.filter(F.zip_with(c, "_k", lambda e, k: F.when(k == "name", e)), lambda e: e.isNotNull())
    rows = rows.select("*", _name_book(named("_e")).alias("_names"), _name_book(named("_s")).alias("_shown"))
    rows = rows.withColumn("_g", F.when(F.size("_names") > 0, F.transform("_g", lambda g: _bare(g, F.col("_names"), F.col("_shown")))).otherwise(F.col("_g")))
    return rows.select(F.col("_id").alias(id_col), _rewritten(F.col("_t"), F.col("_e"), F.col("_g"), F.col("_s")).alias("text"), F.col("_e").alias("entities"), F.col("_k").alias("kinds"))


def op6_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, text, a count for each kind, replaced (entities in all; bare mentions aren't counted)."""
    out = replaced(documents(spark, sf_dir), spark.conf.get(KEY_SETTING, TEST_KEY))
    count = lambda kind: F.size(F.filter("kinds", lambda k: k == kind)).cast("long").alias(f"n_{kind}")
    return out.select("doc_id", "text", *[count(k) for k in KINDS], F.size("entities").cast("long").alias("replaced"))
