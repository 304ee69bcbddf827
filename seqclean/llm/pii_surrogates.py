"""Replacement of personal data by keyed surrogates of the same kind, in SQL expressions.

Entities are found by patterns: e-mail addresses, IPv4 addresses, telephone numbers,
card and account numbers, credentials, and names behind a form of address. Each becomes a
surrogate that is a function of a secret key, the entity's kind, its normal form and an attempt
number. It keeps the format: digits stay digits, letters stay letters of their script and case,
punctuation stays; octets stay valid, a number that passes the Luhn check still does, hexadecimal
stays hexadecimal, a given name keeps script and the gender its form of address tells. The same
entity gets the same surrogate everywhere, in any spelling of the same normal form.

A name is made of words: each surname word is an entity of its own, so that a surname alone meets the
surrogate it has behind a given name; the given name belongs to the whole name, and its surrogate differs
from those of all others with the same surnames.

Distinctness is checked, not hoped for: all distinct entities of the corpus get their first
surrogates, and those that meet a real entity or another's surrogate take further attempts. After
ROUNDS keyed attempts what is left is numbered: a number gives a surrogate of the kind, different
numbers different ones, and no number is used twice, so that every further clash uses up one of the finitely many
values taken. Only entities past their first attempt need a lookup when texts are rewritten.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import discarded, fresh_name, shared_dir, stored

#: Further attempts this many are looked up from a literal map; more are joined to the texts that need them.
LITERAL_ATTEMPTS = 500
#: Keyed attempts before numbers; from the second of them on, formats are used to their full width.
ROUNDS = 8
#: Surrogates in question up to this many are broadcast to the taken values (some 100 bytes each).
BROADCAST_MADE = 50_000
#: Hash buckets in which what is left is numbered, so that no task holds all of it.
NUMBER_BUCKETS = 1_024

# Forms of address with the gender they tell (fixed values).
TITLES = {
    "m": ["Mr", "Mister", "Sir", "Herr", "Herrn", "Monsieur", "Señor", "Sr", "Don", "Signor", "Senhor", "Господин", "Κύριος"],
    "f": ["Mrs", "Ms", "Miss", "Madam", "Frau", "Madame", "Mme", "Mlle", "Señora", "Sra", "Doña", "Signora", "Senhora", "Госпожа", "Κυρία"],
    "n": ["Mx", "Dr", "Prof", "Professor"],
}
# Given names by script and gender (fixed values).
GIVEN = {
    ("latin", "m"): ["Adam", "Bruno", "Carl", "David", "Emil", "Felix", "Georg", "Hugo", "Ivan", "Jonas", "Karim", "Leon", "Marco", "Noel", "Oscar", "Pablo"],
    ("latin", "f"): ["Alma", "Berta", "Clara", "Diana", "Elena", "Frida", "Greta", "Hanna", "Irene", "Julia", "Karin", "Laura", "Marta", "Nadia", "Olivia", "Paula"],
    ("latin", "n"): ["Alex", "Chris", "Dominique", "Eli", "Jordan", "Kim", "Lou", "Morgan", "Noor", "Robin", "Sam", "Sascha", "Taylor", "Toni", "Val", "Yael"],
    ("cyrillic", "m"): ["Антон", "Борис", "Виктор", "Глеб", "Денис", "Егор", "Илья", "Кирилл"],
    ("cyrillic", "f"): ["Анна", "Вера", "Галина", "Дарья", "Елена", "Зоя", "Ирина", "Мария"],
    ("cyrillic", "n"): ["Саша", "Женя", "Валя", "Шура", "Слава", "Тоня", "Паша", "Вася"],
    ("greek", "m"): ["Άρης", "Βασίλης", "Γιάννης", "Δημήτρης", "Ηλίας", "Κώστας", "Νίκος", "Πέτρος"],
    ("greek", "f"): ["Άννα", "Βάσω", "Γεωργία", "Δήμητρα", "Ελένη", "Ζωή", "Ιωάννα", "Μαρία"],
    ("greek", "n"): ["Αλέξης", "Φώτης", "Χρύσα", "Θάλεια", "Λίνος", "Μύρων", "Νεφέλη", "Ορφέας"],
}
# Consonants and vowels of further given names by script, and their endings by gender (fixed values).
SYLLABLES = {"latin": ("bdfghklmnprstvz", "aeiou"), "cyrillic": ("бвгдзклмнпрст", "аеиоу"), "greek": ("βγδζθκλμνπρσ", "αειου")}
ENDINGS = {
    ("latin", "m"): ["rick", "bert", "tus", "man"], ("latin", "f"): ["lina", "rella", "mia", "tina"], ("latin", "n"): ["ny", "rin", "lee", "mi"],
    ("cyrillic", "m"): ["слав", "мир"], ("cyrillic", "f"): ["слава", "нина"], ("cyrillic", "n"): ["ша", "ня"],
    ("greek", "m"): ["ρης", "νος"], ("greek", "f"): ["νη", "ρία"], ("greek", "n"): ["λις", "νις"],
}
GENDERS = ["m", "f", "n"]


def _cased(low: int, high: int) -> list[str]:
    """The lower-case letters of a block that have a capital of their own, and those capitals in the same order."""
    letters = [c for c in map(chr, range(low, high)) if c.islower() and len(c.upper()) == 1 and c.upper() != c and c.upper().lower() == c]
    return ["".join(letters), "".join(letters).upper()]


#: Alphabets whose letters stand for each other. Both cases have the same order, so that spellings in another case keep together.
ALPHABETS = ["0123456789", *_cased(0x61, 0x7B), *_cased(0xDF, 0xFF), *_cased(0x100, 0x180), *_cased(0x3AC, 0x3CF), *_cased(0x430, 0x450), *_cased(0x561, 0x587)]

_OCTET = r"(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])"
_NAME = r"\p{Lu}[\p{L}\p{M}]+(?:[-'’]\p{Lu}[\p{L}\p{M}]+){0,3}"
_TITLE = "(?:" + "|".join(sorted((t for ts in TITLES.values() for t in ts), key=len, reverse=True)) + ")"
_KEYWORD = r"(?i:\b(?:token|secret|passwd|password|api[_-]?key|access[_-]?key)\b) ?[=:]"
PATTERNS = {
    "email": r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}][\p{L}\p{N}._%+-]{0,63}@(?:[\p{L}\p{N}](?:[\p{L}\p{N}-]{0,61}[\p{L}\p{N}])?\.){1,8}\p{L}{2,24}",
    "secret": rf"{_KEYWORD} ?[\"']?[A-Za-z0-9_+/-]{{16,256}}={{0,2}}(?![A-Za-z0-9_+/-])",
    "ip": rf"(?<![\p{{L}}\p{{N}}.]){_OCTET}(?:\.{_OCTET}){{3}}(?![\p{{L}}\p{{N}}]|\.[0-9])",
    "phone": r"(?<![\p{L}\p{N}+])(?:\+[0-9]{1,3}[ .-]?(?:\([0-9]{1,4}\)[ .-]?)?[0-9]{2,4}(?:[ .-]?[0-9]{2,4}){1,4}|\([0-9]{3}\) ?[0-9]{3}[ .-][0-9]{4}|[0-9]{3}[.-][0-9]{3}[.-][0-9]{4})(?![\p{L}\p{N}])",
    "number": r"(?<![\p{L}\p{N}])(?:[0-9]{13,19}|[0-9]{4}(?:[ -][0-9]{4}){3}|[0-9]{3}-[0-9]{2}-[0-9]{4}|[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?)(?![\p{L}\p{N}])",
    "name": rf"(?<![\p{{L}}\p{{N}}]){_TITLE}\.? {_NAME}(?: {_NAME}){{0,2}}",
}
MASTER = "|".join(PATTERNS[k] for k in ("secret", "email", "ip", "phone", "number", "name"))
# What a text must hold for a pattern to match, as tests that fail fast at most characters.
_INITIALS = "".join(sorted({t[0] for ts in TITLES.values() for t in ts}))
_TITLED = rf"(?=[{_INITIALS}]){_TITLE}\.? \p{{Lu}}"
_FIGURES = r"[0-9][0-9 .()-]{5,}[0-9]|\+[0-9]|[A-Z]{2}[0-9]{2} ?[A-Z0-9]{4}"


def may_hold(text: Column) -> Column:
    """False only for texts without any entity."""
    keyed = (text.contains("=") | text.contains(":")) & text.rlike(_KEYWORD)
    return text.contains("@") | text.rlike(_FIGURES) | text.rlike(_TITLED) | keyed


def entities(text: Column) -> Column:
    """All entities of a text, in order."""
    return F.when(may_hold(text), F.regexp_extract_all(text, F.lit(MASTER), F.lit(0))).otherwise(F.array().cast("array<string>"))


def kind_of(e: Column) -> Column:
    """The pattern that an entity matched, told by what only that pattern admits: ``=`` or ``:`` behind a keyword, ``@``, a form of address, ..."""
    digits = F.length(F.regexp_replace(e, "[^0-9]", ""))
    return (
        F.when(e.rlike(f"^{_KEYWORD}"), "secret")
        .when(e.contains("@"), "email")
        .when(e.rlike(rf"^{_OCTET}(\.{_OCTET}){{3}}$"), "ip")
        .when(e.rlike(rf"^{_TITLE}\.? "), "name")
        .when(e.startswith("+") | e.startswith("("), "phone")
        .when(e.rlike(r"^[0-9]{3}[.-][0-9]{3}[.-][0-9]{4}$") & (digits == 10), "phone")
        .otherwise("number")
    )


def _secret_value(e: Column) -> Column:
    return F.regexp_extract(e, r"[A-Za-z0-9_+/-]{16,256}={0,2}$", 0)


def _bare(e: Column) -> Column:
    return F.regexp_replace(e, rf"^{_TITLE}\.? ", "")


def normal_form(kind: Column, e: Column) -> Column:
    """Spellings of one entity share this, and it is never empty: separators and the letter case of addresses and names don't count."""
    return (
        F.when(kind == "secret", _secret_value(e))
        .when(kind == "email", F.lower(e))
        .when(kind == "ip", e)
        .when(kind == "phone", F.concat(F.when(e.startswith("+"), "+").otherwise(""), F.regexp_replace(e, "[^0-9]", "")))
        .when(kind == "number", F.regexp_replace(e, "[^0-9A-Za-z]", ""))
        .otherwise(F.lower(_bare(e)))
    )


def _dice(seed: Column, at: Column) -> Column:
    return F.xxhash64(seed, at)


def _swap(c: Column, dice: Column, alphabets: list[str]) -> Column:
    """A character of the same alphabet; others stay."""
    out = F.when(F.lit(False), c)
    for a in alphabets:
        out = out.when(F.instr(F.lit(a), c) > 0, F.substring(F.lit(a), F.pmod(dice, F.lit(len(a))).cast("int") + 1, F.lit(1)))
    return out.otherwise(c)


def _each(s: Column, make) -> Column:
    """Join of make(character, position) over a string."""
    return F.when(F.length(s) > 0, F.array_join(F.transform(F.sequence(F.lit(1), F.length(s)), lambda i: make(F.substring(s, i, F.lit(1)), i)), "")).otherwise(F.lit(""))


def _luhn_sum(digits: Column) -> Column:
    """Luhn sum of a string of digits whose last one is the check digit."""
    n = F.length(digits)

    def add(i):
        d = F.substring(digits, i, F.lit(1)).cast("int")
        twice = F.pmod(n - i, F.lit(2)) == 1
        return F.when(twice, F.when(d >= 5, 2 * d - 9).otherwise(2 * d)).otherwise(d)

    return F.aggregate(F.transform(F.sequence(F.lit(1), n), add), F.lit(0), lambda a, x: a + x)


def _with_check(body: Column) -> Column:
    """Digits followed by their Luhn check digit."""
    return F.concat(body, F.pmod(10 - F.pmod(_luhn_sum(F.concat(body, F.lit("0"))), F.lit(10)), F.lit(10)).cast("string"))


def _digits_mapped(e: Column, seed: Column, keep: Column) -> Column:
    """Letters and digits of ``e`` by their rank among them, so that separators don't matter; the first ``keep`` stay."""

    def make(c, i):
        rank = F.length(F.regexp_replace(F.substring(e, F.lit(1), i), "[^0-9A-Za-z]", ""))
        return F.when(rank <= keep, c).otherwise(_swap(c, _dice(seed, rank), ALPHABETS[:3]))

    return _each(e, make)


def _number(e: Column, seed: Column) -> Column:
    raw = _digits_mapped(e, seed, F.when(e.rlike("^[A-Z]"), 2).otherwise(1))
    before, after = F.regexp_replace(e, "[^0-9]", ""), F.regexp_replace(raw, "[^0-9]", "")
    plain = ~e.rlike("[A-Za-z]") & (F.length(before) >= 13)
    was_valid = plain & (F.pmod(_luhn_sum(F.when(plain, before).otherwise(F.lit("0"))), F.lit(10)) == 0)
    checked = _with_check(F.when(was_valid, F.substring(after, F.lit(1), F.length(after) - 1)).otherwise(F.lit("0")))
    return F.when(was_valid, F.concat(F.substring(raw, F.lit(1), F.length(raw) - 1), F.right(checked, F.lit(1)))).otherwise(raw)


def _octets(e: Column, seed: Column, attempt: Column) -> Column:
    """Octets of as many digits as before; any from 1 to 254 once a first attempt failed."""

    def make(o, i):
        d = _dice(seed, i)
        same = F.when(F.length(o) == 1, F.pmod(d, F.lit(9)) + 1).when(F.length(o) == 2, F.pmod(d, F.lit(90)) + 10).otherwise(F.pmod(d, F.lit(155)) + 100)
        return F.when(attempt > 0, F.pmod(d, F.lit(254)) + 1).otherwise(same).cast("string")

    return F.array_join(F.transform(F.split(e, r"\."), make), ".")


def _script(word: Column) -> Column:
    return F.when(word.rlike(r"^\p{IsCyrillic}"), "cyrillic").when(word.rlike(r"^\p{IsGreek}"), "greek").otherwise("latin")


def _pick(values: list[str], dice: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, values)), F.pmod(dice, F.lit(len(values))).cast("int") + 1)


def _given(word: Column, gender: Column, seed: Column, attempt: Column) -> Column:
    """A given name of the word's script and the gender: a common one, then two of them, then made of syllables."""
    script = _script(word)
    out = F.when(F.lit(False), word)
    for (s, g), pool in GIVEN.items():
        one, two = _pick(pool, _dice(seed, F.lit(0))), _pick(pool, _dice(seed, F.lit(1)))
        made = F.initcap(F.concat(_syllables(*SYLLABLES[s], seed, F.when(attempt < 5, 3).otherwise(6)), _pick(ENDINGS[s, g], _dice(seed, F.lit(0)))))
        out = out.when((script == s) & (gender == g), F.when(attempt == 0, one).when(attempt == 1, F.concat(one, F.lit("-"), two)).otherwise(made))
    return out


def _syllables(consonants: str, vowels: str, seed: Column, count: Column) -> Column:
    pair = lambda i: F.concat(_swap(F.lit(consonants[0]), _dice(seed, i), [consonants]), _swap(F.lit(vowels[0]), _dice(seed, -i), [vowels]))
    return F.array_join(F.transform(F.sequence(F.lit(1), count), pair), "")


def _numbered_word(word: Column, n: Column) -> Column:
    """A capitalised word of the word's script that spells a number."""
    digits = F.lpad(n.cast("string"), 12, "0")
    spelled = lambda a: F.initcap(F.translate(F.concat(F.lit("9"), digits), "0123456789", a))
    return F.when(_script(word) == "cyrillic", spelled("абвгдежзик")).when(_script(word) == "greek", spelled("αβγδεζηθικ")).otherwise(spelled("abcdefghij"))


def _numbered(kind: Column, e: Column, n: Column) -> Column:
    """A surrogate of the kind that spells the number ``n``; different numbers give different normal forms."""
    spread = F.pmod(F.pmod(n, F.lit(1 << 32)) * F.lit(1664525) + F.lit(0xB0000001), F.lit(1 << 32))  # an odd factor: one-to-one on 32 bits
    octet = lambda k: F.pmod(F.shiftright(spread, 8 * k), F.lit(256)).cast("string")
    value = _secret_value(e)
    return (
        F.when(kind == "secret", F.concat(F.substring(e, F.lit(1), F.length(e) - F.length(value)), F.lpad(F.lower(F.hex(n)), 32, "0")))
        .when(kind == "email", F.concat(F.lit("person"), n.cast("string"), F.lit("@example.org")))
        .when(kind == "ip", F.concat_ws(".", octet(3), octet(2), octet(1), octet(0)))
        .when(kind == "phone", F.concat(F.lit("+999 "), F.regexp_replace(F.lpad(n.cast("string"), 12, "0"), "(.{4})(.{4})(.{4})", "$1 $2 $3")))
        .when(kind == "number", _with_check(F.concat(F.lit("9"), F.lpad(n.cast("string"), 14, "0"))))
        .otherwise(_numbered_word(e, n))
    )


def _made(x: Column) -> Column:
    """The surrogate of a seeded entity (e, kind, gender, attempt, seed) as written; of a name's parts, the word alone."""
    e, kind, seed, attempt = x["e"], x["kind"], x["seed"], x["attempt"]
    value = _secret_value(e)
    is_hex = value.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$")
    secret = F.when(is_hex, _each(value, lambda c, i: _swap(c, _dice(seed, i), [ALPHABETS[0], "abcdef", "ABCDEF"]))).otherwise(_each(value, lambda c, i: _swap(c, _dice(seed, i), ALPHABETS[:3])))
    tail = F.regexp_extract(e, r"\.\p{L}{2,24}$", 0)
    more = F.when(attempt >= 4, F.translate(F.substring(seed, F.lit(1), F.lit(8)), "0123456789", "ghijklmnop")).otherwise("")
    mail = F.concat(more, _each(F.substring(e, F.lit(1), F.length(e) - F.length(tail)), lambda c, i: _swap(c, _dice(seed, i), ALPHABETS)), tail)
    longer = F.when(attempt >= 4, F.translate(F.substring(seed, F.lit(1), F.lit(4)), "0123456789abcdef", "aeioulnrstmdaeio")).otherwise("")
    surname = F.concat(_each(e, lambda c, i: _swap(c, _dice(seed, i), ALPHABETS)), F.when(_script(e) == "latin", longer).otherwise(""))
    keyed = (
        F.when(kind == "secret", F.concat(F.substring(e, F.lit(1), F.length(e) - F.length(value)), secret))
        .when(kind == "email", mail)
        .when(kind == "ip", _octets(e, seed, attempt))
        .when(kind == "phone", _digits_mapped(e, seed, F.when(e.startswith("+"), 1).otherwise(0)))
        .when(kind == "given", _given(e, x["gender"], seed, attempt))
        .when(kind == "surname", surname)
        .otherwise(_number(e, seed))
    )
    return F.when(attempt < ROUNDS, keyed).otherwise(_numbered(kind, e, attempt - ROUNDS))


_PART = "array<struct<e:string,kind:string,norm:string,gender:string>>"


def _parts(e: Column) -> Column:
    """What of an entity as written is replaced on its own: (e, kind, norm, gender), of a name its words, of others themselves.

    The normal form of a given name is the whole name: it belongs to one bearer, surnames to many.
    """
    kind = kind_of(e)
    bare = F.regexp_replace(F.regexp_extract(e, rf"^{_TITLE}\.? ", 0), r"\.? $", "")
    gender = F.when(bare.isin(TITLES["m"]), "m").when(bare.isin(TITLES["f"]), "f").otherwise("n")
    words = F.split(_bare(e), " ")

    def part(w, i):
        given = (F.size(words) > 1) & (i == 0)
        return F.struct(w.alias("e"), F.when(given, "given").otherwise("surname").alias("kind"), F.when(given, normal_form(kind, e)).otherwise(F.lower(w)).alias("norm"), F.when(given, gender).alias("gender"))

    whole = F.array(F.struct(e.alias("e"), kind.alias("kind"), normal_form(kind, e).alias("norm"), F.lit(None).cast("string").alias("gender")))
    return F.when(kind == "name", F.transform(words, part).cast(_PART)).otherwise(whole.cast(_PART))


def described(found: Column) -> Column:
    """Entities as written to (what stands before their parts, their parts)."""
    return F.transform(found, lambda e: F.struct(F.when(kind_of(e) == "name", F.regexp_extract(e, rf"^{_TITLE}\.? ", 0)).otherwise("").alias("head"), _parts(e).alias("parts")))


def _seeded(part: Column, key: str, code: Column) -> Column:
    """A part with its attempt, gender and seed. ``code`` is 4 * attempt + the gender that the corpus settles (0: its own)."""
    gender = F.when(F.pmod(code, F.lit(4)) > 0, F.element_at(F.array(*map(F.lit, GENDERS)), F.greatest(F.pmod(code, F.lit(4)), F.lit(1)).cast("int"))).otherwise(part["gender"])
    attempt = F.shiftright(code, 2)
    seed = F.sha2(F.concat_ws("|", F.lit(key), part["kind"], attempt.cast("string"), part["norm"]), 256)
    return F.struct(part["e"].alias("e"), part["kind"].alias("kind"), gender.alias("gender"), attempt.alias("attempt"), seed.alias("seed"))


def surrogates(known: Column, key: str, code_of) -> Column:
    """Surrogates of described entities; ``code_of`` gives a part's code. A transform for each step, so that a step is computed once."""
    seeded = F.transform(known, lambda x: F.struct(x["head"].alias("head"), F.transform(x["parts"], lambda p: _seeded(p, key, code_of(p))).alias("parts")))
    return F.transform(seeded, lambda x: F.concat(x["head"], F.array_join(F.transform(x["parts"], _made), " ")))


def _value(kind: Column, norm: Column, made: Column) -> Column:
    """What must be distinct: a surrogate's normal form; of a given name, together with the surnames it stands before."""
    rest = F.regexp_replace(norm, r"^\S+ ", "")
    return F.when(kind == "given", F.concat_ws("|", F.lower(made), rest)).when(kind == "surname", F.lower(made)).otherwise(normal_form(kind, made))


def later_attempts(docs: DataFrame, key: str, rounds: int = ROUNDS) -> DataFrame:
    """(kind, norm, code) of the parts whose first surrogate clashes or whose gender their own form of address doesn't settle.

    A surrogate clashes with a real entity of its kind, or with another's surrogate; of
    several in one round the smallest normal form keeps it. A round looks at the losers of the round before
    only; its tables go at the end. Given names that occur with forms of address of
    several genders take the one of m and f that occurs, or a neutral one.
    """
    spark = docs.sparkSession
    shared_dir(spark)
    found = docs.select(F.explode(F.array_distinct(entities(F.col("text")))).alias("e")).distinct()
    found = found.select(F.explode(_parts(F.col("e"))).alias("x")).select("x.*")
    has = lambda g: F.bool_or(F.col("gender") == g)
    settled = F.when(has("m") & ~has("f"), 1).when(has("f") & ~has("m"), 2).otherwise(3)
    mixed = F.coalesce(F.min("gender") != F.max("gender"), F.lit(False))
    real = stored(found.groupBy("kind", "norm").agg(F.min("e").alias("e"), F.min("gender").alias("gender"), F.when(mixed, settled).otherwise(0).cast("long").alias("told")), "entities")
    # few bytes but many computations a row: dealt over all tasks, which run-time coalescing would undo without a number
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def made(parts: DataFrame) -> DataFrame:
        one = F.array(F.struct(F.lit("").alias("head"), F.array(F.struct("e", "kind", "norm", "gender")).alias("parts")))
        out = parts.withColumn("made", surrogates(one, key, lambda p: F.col("attempt") * 4 + F.col("told"))[0])
        return out.withColumn("made", _value(F.col("kind"), F.col("norm"), F.col("made")))

    def lost(tried: DataFrame, taken: list[DataFrame], many: bool) -> DataFrame:
        """Those of ``tried`` that meet a taken value or another that keeps it."""
        rivals = tried.groupBy("kind", "made").agg(F.count("*").alias("n"), F.min("norm").alias("keeps")).where("n > 1").drop("n")
        losers = tried.join(rivals, ["kind", "made"]).where("norm <> keeps").select("kind", "norm")
        wanted = tried.select("kind", "made").distinct()
        for values in taken:
            met = values.select("kind", "made").join(wanted if many else F.broadcast(wanted), ["kind", "made"], "left_semi").distinct()
            losers = losers.unionByName(tried.join(met, ["kind", "made"], "left_semi").select("kind", "norm"))
        return losers.distinct()

    taken, late, mine = [real.select("kind", F.col("norm").alias("made"))], [], [real]

    def kept(df: DataFrame, name: str) -> DataFrame:
        mine.append(stored(df, name))
        return mine[-1]

    at, span = 0, None
    parts = real.withColumn("attempt", F.lit(0).cast("long")).repartition(tasks, "norm")
    while True:
        tried = kept(made(parts), "surrogates")
        losers = kept(lost(tried, taken, tried.count() > BROADCAST_MADE), "losers")
        known = tried if at else tried.where("told > 0")
        late.append(known.join(losers, ["kind", "norm"], "left_anti").select("kind", "norm", (F.col("attempt") * 4 + F.col("told")).alias("code")))
        left = losers.count()
        if not left:
            break
        again = tried.drop("made").join(losers, ["kind", "norm"], "left_semi")
        if at < rounds:
            taken.append(tried.select("kind", "made"))
        at += 1
        if at < rounds:
            parts = again.withColumn("attempt", F.lit(at).cast("long"))
        elif span is None:
            span = left
            parts = _ranked(again).withColumn("attempt", F.lit(ROUNDS) + F.col("nth")).drop("nth")
        else:  # the next block of numbers
            parts = again.withColumn("attempt", F.col("attempt") + span)
    out = late[0]
    for more in late[1:]:
        out = out.unionByName(more)
    out = stored(out, "late-attempts")
    for table in mine:
        discarded(table)
    return out


def _ranked(rows: DataFrame) -> DataFrame:
    """``rows`` (kind, norm, ...) with ``nth``, their place from 0 within the kind, counted in hash buckets."""
    from pyspark.sql import Window

    rows = rows.withColumn("bucket", F.pmod(F.xxhash64("norm"), F.lit(NUMBER_BUCKETS)))
    sizes = rows.groupBy("kind", "bucket").agg(F.count("*").alias("size"))
    before = F.sum("size").over(Window.partitionBy("kind").orderBy("bucket")) - F.col("size")
    offsets = sizes.select("kind", "bucket", before.alias("before"))
    place = F.row_number().over(Window.partitionBy("kind", "bucket").orderBy("norm")) - 1
    return rows.withColumn("place", place).join(F.broadcast(offsets), ["kind", "bucket"]).withColumn("nth", F.col("before") + F.col("place")).drop("bucket", "place", "before")


def _rewrite(text: Column, known: Column, key: str, code_of) -> Column:
    made = surrogates(known, key, code_of)
    pieces = F.split(text, MASTER, -1)
    return F.when(F.size(known) > 0, F.array_join(F.zip_with(pieces, F.concat(made, F.array(F.lit(""))), lambda s, r: F.concat(s, r)), "")).otherwise(text)


def replace_pii(docs: DataFrame, key: str) -> DataFrame:
    """``docs`` with every entity in ``text`` replaced, and a last column n_entities (replacing a namesake).

    Null and empty texts stay as they are, with n_entities 0; texts without entities stay as they are.
    All other columns and all rows stay, repeated ones too, whatever their names. Texts of any length are
    taken whole. Equal texts get equal results; an empty table gives no rows.
    """
    late = later_attempts(docs, key)
    count = late.count()
    name = lambda x: F.concat_ws("|", x["kind"], x["norm"])
    pairs = F.map_from_entries(F.collect_list(F.struct(F.concat_ws("|", "kind", "norm"), F.col("code"))))
    rows = docs.select([F.col(f"`{c}`") for c in docs.columns if c.lower() != "n_entities"])
    columns = rows.columns
    mark, own, known = (fresh_name(columns, n) for n in ("text_mark", "own_attempts", "known_entities"))
    found = F.coalesce(entities(F.col("text")), F.array().cast("array<string>"))
    if count > LITERAL_ATTEMPTS:
        # few texts hold such an entity: their marks meet the codes, and only a text's own codes come back to it
        met = rows.select(F.xxhash64("text").alias("mark"), F.explode(F.flatten(F.transform(found, _parts))).alias("x")).select("mark", "x.kind", "x.norm").distinct()
        maps = stored(met.join(late, ["kind", "norm"]).groupBy("mark").agg(pairs.alias(own)), "text-attempts").withColumnRenamed("mark", mark)
        if maps.count() <= BROADCAST_MADE:
            maps = F.broadcast(maps)
        rows = rows.withColumn(mark, F.xxhash64("text")).join(maps, mark, "left")
    elif count:
        rows = rows.withColumn(own, late.select(pairs).scalar())
    none = F.lit(0).cast("long")
    code_of = (lambda x: F.coalesce(F.element_at(F.col(own), name(x)), none)) if count else (lambda x: none)
    rows = rows.withColumn(known, described(found))
    out = [_rewrite(F.col("text"), F.col(known), key, code_of).alias(c) if c.lower() == "text" else F.col(f"`{c}`") for c in columns]
    return rows.select(*out, F.size(known).cast("long").alias("n_entities"))
